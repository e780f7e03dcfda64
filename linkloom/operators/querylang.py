"""Query language: a text becomes a tree, the tree becomes one DataFrame plan over the index.

    licensed AND (under OR "public license") ANDNOT prefix:copy
    a NEAR/5 b     a THEN b     a WITHIN/3 b     a SENTENCE b     ATLEAST/2(a, b, c)

A leaf is a word, a quoted phrase, or name:argument.  All connectives bind alike, from the left; parentheses group.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CONNECTIVES = ("AND", "OR", "ANDNOT", "NEAR", "THEN", "ADJ", "WITHIN", "SENTENCE", "XOR", "SAMESITE", "BOOST", "DEMOTE")
LEX = re.compile(r'\s*(?:(\(|\)|,)|"([^"]*)"|([A-Z]+)(?:/(\d+))?(?=[\s(])|([a-z_]+):("[^"]*"|[^\s(),]+)|([^\s(),"]+))')


@dataclass(frozen=True)
class Leaf:
    kind: str
    arg: str


@dataclass(frozen=True)
class Node:
    op: str
    args: tuple
    k: int = 0


def parse(text: str) -> Leaf | Node:
    """Tree of a query; ValueError with the place where it can't be read."""
    toks, at = [], 0
    text = text.strip() + " "
    while at < len(text.rstrip()):
        m = LEX.match(text, at)
        if not m:
            raise ValueError(f"can't read {text[at:].strip()!r}")
        toks.append(m)
        at = m.end()
    pos = 0

    def peek():
        return toks[pos] if pos < len(toks) else None

    def one():
        nonlocal pos
        m = peek()
        if m is None:
            raise ValueError("query ends early")
        pos += 1
        if m[1] == "(":
            x = many()
            if peek() is None or peek()[1] != ")":
                raise ValueError("a parenthesis is open")
            pos += 1
            return x
        if m[2] is not None:
            return Leaf("phrase", m[2].lower())
        if m[3] == "ATLEAST":
            if peek() is None or peek()[1] != "(":
                raise ValueError("ATLEAST needs a list")
            pos += 1
            args = [many()]
            while peek() is not None and peek()[1] == ",":
                pos += 1
                args.append(many())
            if peek() is None or peek()[1] != ")":
                raise ValueError("a list is open")
            pos += 1
            return Node("ATLEAST", tuple(args), int(m[4] or 1))
        if m[5]:
            return Leaf(m[5], m[6].strip('"'))
        if m[7]:
            return Leaf("word", m[7].lower())
        raise ValueError(f"unexpected {m[0].strip()!r}")

    def many():
        nonlocal pos
        x = one()
        while (m := peek()) is not None and m[3] in CONNECTIVES:
            pos += 1
            x = Node(m[3], (x, one()), int(m[4] or 0))
        return x

    tree = many()
    if pos < len(toks):
        raise ValueError(f"unexpected {toks[pos][0].strip()!r}")
    return tree


def _ids(df: DataFrame) -> DataFrame:
    return df.select("id").distinct()


def connect(op: str, a: DataFrame, b: DataFrame, k: int = 0, site: DataFrame | None = None) -> DataFrame:
    """Hits (id, pos, sent, e) of a connective over hits of its operands; joins are on the page, so hits of one page meet in one task."""
    r = b.select(F.col("id"), F.col("pos").alias("pos_b"), F.col("sent").alias("sent_b"), F.col("e").alias("e_b"))
    if op == "AND":
        return a.join(_ids(b), "id", "left_semi").unionByName(b.join(_ids(a), "id", "left_semi"))
    if op == "OR":
        return a.unionByName(b)
    if op == "ANDNOT":
        return a.join(_ids(b), "id", "left_anti")
    if op == "XOR":
        return a.join(_ids(b), "id", "left_anti").unionByName(b.join(_ids(a), "id", "left_anti"))
    if op == "THEN":
        last = b.groupBy("id").agg(F.max("pos").alias("last"))
        return a.join(last, "id").where("pos < last").drop("last")
    if op == "SENTENCE":
        return a.join(r, "id").where("sent = sent_b and pos <> pos_b").select("id", "pos", "sent", (F.col("e") + F.col("e_b")).alias("e"))
    if op in ("NEAR", "WITHIN", "ADJ"):
        k = 1 if op == "ADJ" else k or 5
        grid = lambda p: F.floor(p / k)
        x = a.withColumn("g", F.explode(F.array(*[grid(F.col("pos")) + d for d in ((-1, 0, 1) if op == "NEAR" else (0, 1))])))
        j = x.join(r.withColumn("g", grid(F.col("pos_b"))), ["id", "g"])
        gap = F.col("pos_b") - F.col("pos")
        near = j.where(F.abs(gap).between(1, k) if op == "NEAR" else gap.between(1, k))
        return near.select("id", "pos", "sent", (F.col("e") + F.col("e_b")).alias("e"))
    if op == "BOOST":
        return a.unionByName(b.join(_ids(a), "id", "left_semi"))
    if op == "DEMOTE":
        return a.unionByName(b.join(_ids(a), "id", "left_semi").withColumn("e", -F.col("e")))
    if op == "SAMESITE":
        if site is None:
            raise ValueError("SAMESITE needs the sites of pages")
        sa, sb = a.join(site, "id"), b.join(site, "id")
        both = sa.select("site").distinct().join(sb.select("site").distinct(), "site")
        return sa.unionByName(sb).join(both, "site", "left_semi").drop("site")
    raise ValueError(op)


def at_least(m: int, parts: list[DataFrame]) -> DataFrame:
    all_ = parts[0].withColumn("op", F.lit(0))
    for i, p in enumerate(parts[1:], 1):
        all_ = all_.unionByName(p.withColumn("op", F.lit(i)))
    ok = all_.groupBy("id").agg(F.countDistinct("op").alias("n")).where(F.col("n") >= m).select("id")
    return all_.join(ok, "id", "left_semi").drop("op")


def plan(tree: Leaf | Node, leaf: Callable[[str, str], DataFrame], site: DataFrame | None = None) -> DataFrame:
    """One DataFrame for the whole tree; leaf gives the hits of a kind and argument."""
    if isinstance(tree, Leaf):
        return leaf(tree.kind, tree.arg)
    parts = [plan(x, leaf, site) for x in tree.args]
    return at_least(tree.k, parts) if tree.op == "ATLEAST" else connect(tree.op, *parts, tree.k, site)


def with_phrases(tree: Leaf | Node, known: frozenset[str]) -> Leaf | Node:
    """Words side by side under ADJ that make an indexed phrase become one phrase leaf."""
    if isinstance(tree, Leaf):
        return tree
    args = tuple(with_phrases(x, known) for x in tree.args)
    if tree.op == "ADJ" and all(isinstance(x, Leaf) and x.kind in ("word", "phrase") for x in args):
        joined = " ".join(x.arg for x in args)
        if joined in known:
            return Leaf("phrase", joined)
    return Node(tree.op, args, tree.k)
