"""Operator 8: licences of documents by sparse TF-IDF cosine to templates, inherited down the directory tree.

Templates are short headers, written below, and the full texts of common licences in ``licence_texts``.  Every line of a document, and every window of
as many words as a header has, wherever it begins and whatever lines it crosses, is compared with the headers; the document as a whole is compared with all.
``HEADER`` or more of a line or window gives the document its own licence; a document that as a whole reaches ``WHOLE`` is a licence file and also covers
its directory.  An SPDX tag is a header of cosine 1 that names its licence itself.  A document without a licence of its own takes that of the
nearest ancestor directory that has one; of several licence files in a directory the closest, then the smallest id, counts.

Terms are words; a term's weight is ln((1 + N) / (1 + n)) + 1 with N all documents and n those that have it, counted for the templates' terms over the
whole corpus.  Words of no template weigh as one that no document has: they only make a text less alike.

Only documents that can reach a threshold are compared in full: a cosine is at most the root of the template's squared weight in the terms that the
document has, and at most the root of the known share of the document's own squared weight.  Both bounds need one row a document and term.

Paths: the documents have none, so a document lies at /source/lang/<id div 4096>/<id div 64>/<id>; another path column may be given.

Defined results: null and empty texts have no licence of their own but inherit; a text of any length is compared whole; a null path (here a null id, source or
language) inherits nothing; rows that share an id are one place and each get a row; ties: of equal cosines lines come before windows, the first line before
later ones, and the first template before later ones.  An empty table gives an empty result.  Further columns, whatever their names, are not looked at.
"""

from __future__ import annotations

import re
from collections.abc import Iterator, Sequence
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.llm import textkern as K
from linkloom.llm.common import cut, table

HEADER, WHOLE = 0.6, 0.6
GNU = "This program is free software: you can redistribute it and/or modify it under the terms of the GNU {0} General Public License as published by the Free Software Foundation, either version {1} of the License, or any later version."
OLD = "This {2} is free software; you can redistribute it and/or modify it under the terms of the GNU {0} General Public License as published by the Free Software Foundation; either version {1} of the License, or (at your option) any later version."
CC = {
    "CC-BY": "Attribution", "CC-BY-SA": "Attribution-ShareAlike", "CC-BY-ND": "Attribution-NoDerivatives", "CC-BY-NC": "Attribution-NonCommercial",
    "CC-BY-NC-SA": "Attribution-NonCommercial-ShareAlike", "CC-BY-NC-ND": "Attribution-NonCommercial-NoDerivatives",
}
HEADERS: tuple[tuple[str, str], ...] = (
    ("MIT", "Released under the MIT License."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction"),
    ("MIT", "Use of this source code is governed by an MIT-style license that can be found in the LICENSE file."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version."),
    ("GPL-2.0", OLD.format("", "2", "program")),
    ("GPL-2.0", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License version 2 as published by the Free Software Foundation."),
    ("LGPL-2.1", OLD.format("Lesser", "2.1", "library")),
    ("LGPL-3.0", GNU.format("Lesser", "3")),
    ("AGPL-3.0", GNU.format("Affero", "3")),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("EPL-2.0", "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0"),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met"),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file."),
    ("BSL-1.0", "Distributed under the Boost Software License, Version 1.0."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
    ("CC0-1.0", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."),
    ("CC0-1.0", "Licensed under CC0 1.0."),
    *((f"{k}-4.0", f"Licensed under {k.replace('CC-', 'CC ')} 4.0.") for k in CC),
    *((f"{k}-4.0", f"This work is licensed under a Creative Commons {v} 4.0 International License.") for k, v in CC.items()),
    ("Proprietary", "All rights reserved."),
)
FULL = tuple((p.stem, p.read_text()) for p in sorted((Path(__file__).parent / "licence_texts").glob("*.txt")))
TEMPLATES: tuple[tuple[str, str], ...] = HEADERS + FULL
#: A template of at most so many words is a header.
HEADER_WORDS = 60
SPDX = re.compile(r"SPDX-License-Identifier:\s*\(?([A-Za-z0-9.+-]+(?:\)?\s+(?:OR|AND|WITH)\s+\(?[A-Za-z0-9.+-]+)*)")


class Matcher:
    """Cosines of spans of tokens to all templates at once."""

    def __init__(self, templates: Sequence[tuple[str, str]], df: np.ndarray | None = None, n_docs: int = 0):
        tok = K.Tokens(pa.array([t for _, t in templates], pa.string()))
        self.vocab = np.unique(tok.hash)
        v = len(self.vocab)
        df = np.zeros(v) if df is None else df
        self.idf = np.log((1.0 + n_docs) / (1.0 + df)) + 1.0
        self.other = np.log(1.0 + n_docs) + 1.0
        tf = np.zeros((len(templates), v))
        np.add.at(tf, (tok.doc, np.searchsorted(self.vocab, tok.hash)), 1.0)
        tf *= self.idf
        self.unit = tf / np.linalg.norm(tf, axis=1, keepdims=True)
        self.words = tok.count
        self.headers = np.flatnonzero(tok.count <= HEADER_WORDS)

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(self.vocab, h), len(self.vocab) - 1)
        return at, self.vocab[at] == h

    def terms(self, at: np.ndarray, known: np.ndarray, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Units that have known terms; where in the next two each begins; its terms; and their weights."""
        v = len(self.vocab)
        both, tf = np.unique(unit[known] * v + at[known], return_counts=True)
        units, term = both // v, both % v
        starts = np.flatnonzero(np.diff(units, prepend=-1))
        return units[starts], starts, term, tf * self.idf[term]

    def best(self, h: np.ndarray, unit: np.ndarray, n: int, least: float = 0.0, only: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Greatest cosine and template of each of n units; ``unit`` says which one a token is in.

        least: units that can't reach it get 0 and -1.  only: templates that are compared, by default all.
        """
        only = np.arange(len(self.unit)) if only is None else only
        at, known = self.find(h)
        top, which = np.zeros(n), np.full(n, -1)
        units, starts, term, w = self.terms(at, known, unit)
        if not len(units):
            return top, which
        own = np.add.reduceat(w * w, starts)
        strange = np.bincount(unit[~known], minlength=n)[units] * self.other**2  # at least what unknown words weigh
        live = own >= (least * least - 1e-9) * (own + strange)
        units, own = units[live], own[live]
        take = np.repeat(live, np.diff(np.append(starts, len(term))))
        term, w, starts = term[take], w[take], np.concatenate([[0], np.cumsum(np.diff(np.append(starts, len(term)))[live])])[:-1]
        if not len(units):
            return top, which
        dots = np.add.reduceat(w[:, None] * self.unit[only].T[term], starts, axis=0)
        slow = np.zeros(n, bool)
        slow[units] = True
        part = ~known & slow[unit]
        pairs = np.stack([unit[part].astype(np.uint64), h[part]])
        pairs = pairs[:, np.lexsort((pairs[1], pairs[0]))]
        new = np.ones(pairs.shape[1], bool)
        new[1:] = (np.diff(pairs[0]) != 0) | (pairs[1][1:] != pairs[1][:-1])
        first = np.flatnonzero(new)
        reps = np.diff(np.append(first, len(new)))
        rest = np.bincount(pairs[0][first].astype(np.int64), (reps * self.other) ** 2, n) if len(first) else np.zeros(n)
        cos = dots / np.sqrt(own + rest[units])[:, None]
        top[units], which[units] = cos.max(axis=1), only[cos.argmax(axis=1)]
        return top, which

    def reachable(self, h: np.ndarray, doc: np.ndarray, n: int, least: float) -> np.ndarray:
        """documents x templates: whether the document's terms hold enough of the template's weight for some span to reach ``least``."""
        out = np.zeros((n, len(self.unit)), bool)
        at, known = self.find(h)
        units, starts, term, _ = self.terms(at, known, doc)
        if len(units):
            out[units] = np.add.reduceat((self.unit**2).T[term], starts, axis=0) >= least * least - 1e-9
        return out

    def windows(self, h: np.ndarray, first: np.ndarray, can: np.ndarray, least: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(document, cosine, template) of windows of a header's length that reach ``least``; document i has tokens first[i] to first[i + 1]."""
        for t in self.headers:
            size = int(self.words[t])
            docs = np.flatnonzero(can[:, t] & (np.diff(first) > size))
            if not len(docs):
                continue
            n = np.diff(first)[docs]
            end = np.cumsum(n)
            own = h[np.repeat(first[docs] - (end - n), n) + np.arange(end[-1])]
            at, known = self.find(own)
            dot = np.concatenate([[0.0], np.cumsum(np.where(known, self.idf[at] * self.unit[t][at], 0.0))])
            norm = np.concatenate([[0.0], np.cumsum(np.where(known, self.idf[at], self.other) ** 2)])
            begin = np.concatenate([np.arange(e - k, e - size + 1) for e, k in zip(end, n)])
            d = dot[begin + size] - dot[begin]
            begin = begin[d >= least * np.sqrt(norm[begin + size] - norm[begin]) - 1e-9]  # a repeated word only makes the norm greater
            for some in np.array_split(begin, -(-len(begin) * size // 500_000) or 1):
                if len(some):
                    tokens = own[(some[:, None] + np.arange(size)).ravel()]
                    cos, which = self.best(tokens, np.repeat(np.arange(len(some)), size), len(some), least, self.headers)
                    ok = cos >= least
                    yield docs[np.searchsorted(end, some[ok], side="right")], cos[ok], which[ok]


def lines_of(tok: K.Tokens) -> np.ndarray:
    """Number of the line, counted through the slice, that each token is in."""
    return np.searchsorted(np.union1d(np.flatnonzero(tok.data == 10), tok.offsets[1:] - 1), tok.starts)


def term_counts(docs: DataFrame, matcher: Matcher) -> tuple[np.ndarray, int]:
    """Documents that have each template term, and all documents; a row a term reaches the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = len(matcher.vocab)
        df, n = np.zeros(v + 1, np.int64), 0
        for batch in batches:
            texts = K.column(batch, "text")
            n += len(texts)
            for lo, hi in K.slices(texts):
                tok = K.Tokens(texts.slice(lo, hi - lo))
                at, known = matcher.find(tok.hash)
                df[:v] += np.bincount(np.unique(tok.doc[known] * v + at[known]) % v, minlength=v)
        df[v] = n
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(v + 1, dtype=np.int32)), pa.array(df)], names=["term", "n"])

    out = np.zeros(len(matcher.vocab) + 1)
    for term, n in docs.select("text").mapInArrow(run, "term int, n long").groupBy("term").agg(F.sum("n")).collect():
        out[term] = n
    return out[:-1], int(out[-1])


def headers_in(matcher: Matcher, tok: K.Tokens, k: int, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Greatest cosine of a line or window of each of k documents to a header, and the header."""
    top, kind = np.zeros(k), np.full(k, -1)
    can = matcher.reachable(tok.hash, tok.doc, k, least)
    some = can[:, matcher.headers].any(axis=1)[tok.doc]
    if not some.any():
        return top, kind
    line, doc = lines_of(tok)[some], tok.doc[some]
    number, line = np.unique(line, return_inverse=True)
    cos, which = matcher.best(tok.hash[some], line, len(number), least, matcher.headers)
    of = np.zeros(len(number), np.int64)
    of[line] = doc
    order = np.lexsort((-np.arange(len(cos)), cos))  # the best line last, the first of equals
    top[of[order]], kind[of[order]] = cos[order], which[order]
    for doc, cos, which in matcher.windows(tok.hash, tok.first, can, least):
        order = np.lexsort((-which, cos))
        doc, cos, which = doc[order], cos[order], which[order]
        more = cos > top[doc] + 1e-12
        top[doc[more]], kind[doc[more]] = cos[more], which[more]
    return top, kind


def own_licences(docs: DataFrame, templates: Sequence[tuple[str, str]] = TEMPLATES, header: float = HEADER, whole: float = WHOLE) -> DataFrame:
    """docs (id, path, text) without text, with licence, cosine and is_file where a document has its own."""
    df, n = term_counts(docs, Matcher(templates))
    matcher = Matcher(templates, df, n)
    names = np.array([x for x, _ in templates] + [None], object)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = K.column(batch, "text")
            for lo, hi in K.slices(texts):
                own, k = texts.slice(lo, hi - lo), hi - lo
                tok = K.Tokens(own)
                top, kind = headers_in(matcher, tok, k, header)
                full, file_of = matcher.best(tok.hash, tok.doc, k, whole)
                is_file = full >= whole
                kind = np.where(is_file, file_of, np.where(top >= header, kind, -1))
                value = np.where(kind >= 0, np.where(is_file, full, top), 0.0)
                licence = names[kind]
                for i in np.flatnonzero(pc.fill_null(pc.match_substring(own, "SPDX-License-Identifier:"), False).to_numpy(zero_copy_only=False)):
                    tag = SPDX.search(own[int(i)].as_py())
                    if tag and not is_file[i]:
                        licence[i], value[i] = " ".join(tag.group(1).replace("(", "").replace(")", "").split()), 1.0
                some = batch.slice(lo, k)
                yield pa.RecordBatch.from_arrays(
                    [K.column(some, "id"), K.column(some, "path"), pa.array(licence, pa.string()), pa.array(value), pa.array(is_file)],
                    names=["id", "path", "licence", "cosine", "is_file"],
                )

    return docs.mapInArrow(run, "id long, path string, licence string, cosine double, is_file boolean")


def ancestors(path: Column) -> Column:
    """All directories of a path, the nearest last."""
    parts = F.split(path, "/")
    return F.transform(F.sequence(F.lit(1), F.size(parts) - 1), lambda n: F.array_join(F.slice(parts, 1, n), "/"))


def scan(docs: DataFrame, templates: Sequence[tuple[str, str]] = TEMPLATES, id_col: str = "doc_id", text_col: str = "text", path: Column | None = None) -> DataFrame:
    """(doc_id, path, licence, how, cosine, from_doc_id) of every row; how: header, file, inherited or none."""
    if path is None:
        i = F.col(f"`{id_col}`").cast("long")
        path = F.concat(F.lit("/"), F.col("source"), F.lit("/"), F.col("lang"), F.lit("/"), F.expr(f"cast(`{id_col}` as long) div 4096"), F.lit("/"), F.expr(f"cast(`{id_col}` as long) div 64"), F.lit("/"), i)
    rows = docs.select(F.col(f"`{id_col}`").cast("long").alias("id"), path.alias("path"), F.col(f"`{text_col}`").cast("string").alias("text"))
    own = cut(own_licences(rows, templates))
    files = own.where("is_file and path is not null").withColumn("dir", F.element_at(ancestors(F.col("path")), -1))
    files = files.groupBy("dir").agg(F.max_by(F.struct("licence", "cosine", "id"), F.struct("cosine", -F.col("id"))).alias("f"))
    bare = own.where("licence is null")
    bare = bare.withColumn("home", F.element_at(ancestors(F.col("path")), -1))
    steps = bare.select("home").where("home is not null").distinct().select("home", F.explode(F.array_append(ancestors(F.col("home")), F.col("home"))).alias("dir"))
    near = steps.join(files, "dir").groupBy("home").agg(F.max_by("f", F.length("dir")).alias("f"))
    taken = bare.join(near, "home", "left").select(
        "id", "path", F.col("f.licence").alias("licence"), F.when(F.col("f").isNull(), "none").otherwise("inherited").alias("how"),
        F.coalesce("f.cosine", F.lit(0.0)).alias("cosine"), F.col("f.id").alias("from_doc_id"),
    )
    have = own.where("licence is not null").select("id", "path", "licence", F.when(F.col("is_file"), "file").otherwise("header").alias("how"), "cosine", F.col("id").alias("from_doc_id"))
    return have.unionByName(taken).withColumnRenamed("id", "doc_id")


def op8_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
