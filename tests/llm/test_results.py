"""Whole results of the operators recomputed in plain Python, and odd input for every operator and pipeline stage."""

from __future__ import annotations

import base64
import itertools
import math
import random
import re
import textwrap
from collections import Counter, defaultdict
from fractions import Fraction
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyspark
import pytest
from pyspark.sql import functions as F

from linkloom.llm import decontaminate, huffman, iblt, licenses, linededup, minhash, mixing, quality, textkern, toxicity, wrapper

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
MASK = (1 << 64) - 1


def read(spark, name):
    return spark.read.parquet(f"{SF}/{name}.parquet")


# -- plain twins of the hashes ----------------------------------------------------------------------------------------------------------


def mix(x: int) -> int:
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & MASK
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & MASK
    return x ^ (x >> 31)


def word_hash(w: bytes) -> int:
    total, p = 0, 1
    for b in w:
        total += (b + 1) * p
        p = p * (0x9E3779B97F4A7C15 | 1) & MASK
    return mix((total + len(w)) & MASK)


def gram(hs: list[int], skip: int = 0) -> int:
    h = (0x51ED270B * len(hs) + 0x2545F491 * skip) & MASK
    for x in hs:
        h = mix((h * 0xD6E8FEB86659FD93 + x) & MASK)
    return h


def places_toxic(text: str | None) -> set[int]:
    hs = [word_hash(w.encode()) for w in re.findall(r"[0-9A-Za-z_\x80-\U0010ffff]+", (text or "").lower())]
    out = set(hs)
    for skip in (0, 1, 2):
        out |= {gram([hs[i], hs[i + 1 + skip]], skip) for i in range(len(hs) - 1 - skip)}
    return {h % toxicity.PLACES for h in out}


def places_quality(text: str | None) -> set[int]:
    toks = re.findall(r"[0-9A-Za-z_\x80-\U0010ffff]+|[!-/:-@\[-^`{-~]+", text or "")
    hs, forms = [word_hash(t.encode()) for t in toks], []
    for i, t in enumerate(toks):
        raw, mark = t.encode(), not re.match(r"[0-9A-Za-z_\x80-\U0010ffff]", t)
        up, low, dig = sum(65 <= b <= 90 for b in raw), sum(97 <= b <= 122 or b >= 128 for b in raw), sum(48 <= b <= 57 for b in raw)
        code = (up > 0) + 2 * (up > 1) + 4 * (low > 0) + 8 * (dig > 0) + 16 * mark + 32 * (i > 0 and hs[i] == hs[i - 1]) + (64 * min(len(raw), 3) if mark else 0)
        forms.append(mix(code + (1 << 40)))
    out = set(hs) | set(forms)
    for seq, sizes in ((hs, (2,)), (forms, (2, 3))):
        for n in sizes:
            out |= {gram(seq[i : i + n]) for i in range(len(seq) - n + 1)}
    return {h % quality.PLACES for h in out}


def training(spark, label):
    """(ids in the order of their hash, labels by id, texts by id) from the given tables."""
    texts = {r.doc_id: r.text for r in read(spark, "documents").collect()}
    y = defaultdict(set)
    for r in read(spark, "labels").collect():
        if r.doc_id is not None and r[label] in (0, 1):
            y[r.doc_id].add(r[label])
    y = {i: min(v) for i, v in y.items() if len(v) == 1 and i in texts}
    return sorted(y, key=lambda i: (mix(i & MASK), i)), y, texts


def test_toxicity_query_recomputed(spark):
    ids, y, texts = training(spark, "toxic")
    rows = [sorted(places_toxic(texts[i])) for i in ids]
    z, n, bz, bn, b = defaultdict(float), defaultdict(float), 0.0, 0.0, 0.0

    def weight(i):
        return 0.0 if abs(z[i]) <= toxicity.L1 else (math.copysign(toxicity.L1, z[i]) - z[i]) / ((toxicity.BETA + math.sqrt(n[i])) / toxicity.ALPHA + toxicity.L2)

    for _ in range(toxicity.EPOCHS):
        for i, r in zip(ids, rows):
            w = {p: weight(p) for p in r}
            g = 1 / (1 + math.exp(-max(-35, min(35, sum(w.values()) + b)))) - y[i]
            for p in r:
                s = (math.sqrt(n[p] + g * g) - math.sqrt(n[p])) / toxicity.ALPHA
                z[p] += g - s * w[p]
                n[p] += g * g
            bz += g - (math.sqrt(bn + g * g) - math.sqrt(bn)) / toxicity.ALPHA * b
            bn += g * g
            b = -bz / ((toxicity.BETA + math.sqrt(bn)) / toxicity.ALPHA)
    got = toxicity.op3_toxicity_ftrl(spark, SF).collect()
    assert len(got) == len(texts)
    for r in got:
        want = 1 / (1 + math.exp(-sum(weight(p) for p in places_toxic(texts[r.doc_id]) if p in z) - b))
        assert abs(r.score - want) < 1e-6 and r.toxic == (r.score >= toxicity.CUT)


def test_quality_query_recomputed(spark):
    ids, y, texts = training(spark, "quality")
    rows = {i: sorted(places_quality(texts[i])) for i in ids}
    count = {0: Counter(), 1: Counter()}
    for i in ids:
        count[y[i]].update(rows[i])
    total = {c: sum(count[c].values()) + quality.SMOOTH * quality.PLACES for c in (0, 1)}

    def ratio(p):
        return math.log((count[1][p] + quality.SMOOTH) / total[1]) - math.log((count[0][p] + quality.SMOOTH) / total[0])

    def vector(ps):
        v = {p: ratio(p) for p in ps}
        size = math.sqrt(sum(x * x for x in v.values())) or 1.0
        return {p: x / size for p, x in v.items()}

    xs, w, bias, dual = [vector(rows[i]) for i in ids], defaultdict(float), 0.0, [0.0] * len(ids)
    rng = np.random.default_rng(1)
    for _ in range(quality.EPOCHS):
        moved = 0.0
        for k in rng.permutation(len(ids)):
            s = 1.0 if y[ids[k]] else -1.0
            grad = s * (sum(w[p] * x for p, x in xs[k].items()) + bias) - 1.0
            new = min(max(dual[k] - grad / (2.0 if xs[k] else 1.0), 0.0), quality.COST)
            step, dual[k] = (new - dual[k]) * s, new
            for p, x in xs[k].items():
                w[p] += step * x
            bias += step
            moved = max(moved, abs(step))
        if moved < 1e-3:
            break
    got = quality.op10_quality_nbsvm(spark, SF).collect()
    assert len(got) == len(texts)
    for r in got:
        want = sum(w[p] * x for p, x in vector(places_quality(texts[r.doc_id])).items()) + bias
        assert abs(r.margin - want) < 2e-3 and r.keep == (r.margin >= 0)


# -- 1 wrapper --------------------------------------------------------------------------------------------------------------------------


def test_wrapper_query_recomputed(spark):
    """From the alignment on, the whole result again in plain Python: distinct pages, constant nodes, contents."""
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    rows = wrapper.aligned(pages).collect()
    assert len(rows) == pages.where("page_id is not null").count()
    by = defaultdict(list)
    for r in rows:
        by[r.host, r.part].append([(s.node, s.text) for s in r.slots])
    fixed = defaultdict(set)
    for key, all_slots in by.items():
        own = {tuple(s) for s in all_slots}
        texts = defaultdict(Counter)
        for slots in own:
            for node, text in slots:
                if node >= 0:
                    texts[node][text] += 1
        often = {n: c for n, c in texts.items() if sum(c.values()) >= wrapper.SEEN * len(own)}
        share = {n: sum(x for x in c.values() if x > 1) / sum(c.values()) for n, c in often.items()}
        for n, c in often.items():
            have, most = sum(c.values()), max(c.values())
            turns = sum(x for x in c.values() if x > 1 and x * wrapper.FEW >= len(own))
            if most > 1 and most >= wrapper.SAME * have or turns >= wrapper.SAME * have and (min(share.values()) <= wrapper.TWINS or 2 * len(c) < have):
                fixed[key].add(n)
    want = {r.page: "\n".join(s.text for s in r.slots if s.node not in fixed[r.host, r.part]) for r in rows}
    got = {r.page_id: r for r in wrapper.extract(pages).collect()}
    assert {i: r.content for i, r in got.items()} == want
    assert all(r.n_texts - r.n_template == (len(want[i].split("\n")) if want[i] else 0) for i, r in got.items())


def framed(spark, pages, least):
    """(content kept, content, frame left, frame) in characters, on hosts of so many pages; content is what stands inside the article."""
    html = {r.page_id: r.html or "" for r in pages.collect()}
    got = wrapper.extract(pages).collect()
    many = {h for h, n in Counter(r.host for r in got).items() if n >= least}
    kept = content = left = frame = 0
    for r in got:
        if r.host in many:
            texts, tree, inside = set(r.content.split("\n")), wrapper.dom(html[r.page_id]), set()
            for node in wrapper.walk(tree):
                if node.tag == "article":
                    inside |= {id(x) for x in wrapper.walk(node)}
            for node in wrapper.walk(tree):
                if node.text and node.tag != "title" and id(node) in inside:
                    content, kept = content + len(node.text), kept + len(node.text) * (node.text in texts)
                elif node.text and node.tag != "title":
                    frame, left = frame + len(node.text), left + len(node.text) * (node.text in texts)
    return kept, content, left, frame


def test_boilerplate_goes_and_content_stays(spark):
    """The given pages draw their navigation, advertisement and footer from 60 a host, so hosts must be large enough for these to repeat."""
    kept, content, left, frame = framed(spark, spark.read.parquet("/root/testdata/sf0.1/pages.parquet"), 100)
    print(kept, content, left, frame)
    assert content and frame and kept >= 0.97 * content and left <= 0.1 * frame, (kept, content, left, frame)


def test_deep_and_wide_pages(spark):
    deep, wide = "<div>" * 100_000 + "end{}", "<ul>" + "<li>{0}</li>" * 50_000 + "</ul><p>tail {0}</p>"
    rows = [(i, "http://deep.example/", deep.format(i)) for i in range(2)] + [(10 + i, "http://wide.example/", wide.format(i)) for i in range(2)]
    rows += [(20, "http://close.example/", "<div>" * 50_000 + "</b>" * 50_000), (21, "http://close.example/", "<a" * 200_000), (22, "http://close.example/", "<!--" * 50_000)]
    got = {r.page_id: r for r in wrapper.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[0].content == "end0" and got[11].n_texts == 50_001 and got[10].content.endswith("tail 0")
    assert len(got) == 7


def test_wide_levels_fall_back_to_both_ends(monkeypatch):
    a, b = (wrapper.dom("<ul>" + "".join(f"<{t}>{t}</{t}>" for t in tags) + "</ul>") for tags in ("ppbbpp", "ppip"))
    full = wrapper.match(a, b)
    monkeypatch.setattr(wrapper, "WIDE", 3)
    ends = wrapper.match(a, b)
    assert full[0] == ends[0] and len(ends[1]) == 2 + 3
    rng = random.Random(4)
    tall = ["".join(f"<p>{rng.randrange(30)}</p>" for _ in range(90)) for _ in range(2)]
    x, y = map(wrapper.dom, tall)
    monkeypatch.setattr(wrapper, "WIDE", 1 << 20)
    weight, pairs = wrapper.match(x, y)  # 90 x 90 children: the numpy path; best by a plain table
    best = [[0] * 91 for _ in range(91)]
    for i, j in itertools.product(range(90), range(90)):
        best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + 2 + (x.kids[i].text == y.kids[j].text))
    assert weight == 2 + best[90][90] == sum(2 + (x.kids[i - 1].text == y.kids[j - 1].text if i else 0) for i, j in pairs)


def plain_match(a, b):
    """Weight and pairs of the best alignment by a whole table for every pair of nodes; of equal ones that which leaves out the later child of a."""
    m, n, inner = len(a.kids), len(b.kids), {}
    best = [[0] * (n + 1) for _ in range(m + 1)]
    for i, j in itertools.product(range(m), range(n)):
        inner[i, j] = plain_match(a.kids[i], b.kids[j]) if a.kids[i].tag == b.kids[j].tag else (0, [])
        best[i + 1][j + 1] = max(best[i][j + 1], best[i + 1][j], best[i][j] + inner[i, j][0])
    i, j, chosen = m, n, []
    while i and j:
        if best[i][j] == best[i - 1][j]:
            i -= 1
        elif best[i][j] == best[i][j - 1]:
            j -= 1
        else:
            i, j = i - 1, j - 1
            chosen.append(inner[i, j][1])
    own = 2 + (1 if a.text and a.text == b.text else 0)
    return own + best[m][n], [(a.no, b.no), *itertools.chain.from_iterable(chosen[::-1])]


def test_wide_levels_align_whole():
    """Over 2^20 pairs of one level, unlike at both ends: what stands between aligns as in a narrow level."""
    rng = random.Random(9)
    item = "<{0}>{1}</{0}>"
    x, y = ([(rng.choice("pbi"), rng.randrange(300)) for _ in range(1100)] for _ in range(2))
    for one, two in ((x, y), (x, x[:500] + y[:7] + x[510:])):
        a, b = wrapper.dom("<u>1</u>" + "".join(item.format(*k) for k in one) + "<em>1</em>"), wrapper.dom("".join(item.format(*k) for k in two) + "<em>1</em><s>2</s>")
        assert wrapper.match(a, b) == plain_match(a, b)


def test_sizes_and_caches_change_no_alignment(monkeypatch):
    """Tables in numpy or not, rare texts apart or not, weights remembered or not: always the alignment of the whole table."""
    rng = random.Random(10)

    def html(depth, width, tags, texts):
        kids = "".join(html(depth - 1, width, tags, texts) for _ in range(rng.randint(0, width))) if depth else ""
        return "<{0}>{1}{2}</{0}>".format(rng.choice(tags), rng.choice(texts), kids)

    for depth, width, tags, texts in itertools.product((1, 2), (4, 9), (["b"], ["b", "i", "u"]), (["", "x", "y"], range(40))):
        for _ in range(2):
            a, b = (wrapper.dom("".join(html(depth, width, tags, texts) for _ in range(width))) for _ in range(2))
            want = plain_match(a, b)
            for wide, rare, memo in ((4096, 64, 1 << 20), (0, 64, 1 << 20), (0, 0, 1), (0, 3, 5), (10**9, 0, 1)):
                monkeypatch.setattr(wrapper, "WIDE", wide)
                monkeypatch.setattr(wrapper, "RARE", rare)
                monkeypatch.setattr(wrapper, "MEMO", memo)
                assert wrapper.match(a, b) == want


def test_template_of_wide_pages(spark):
    """1,100 items between an advertisement and a story whose tags differ from page to page are template, as ten items are."""
    rows = []
    for host, n in (("narrow", 10), ("wide", 1100)):
        menu = "".join(f"<li>Menu {k}</li>" for k in range(n))
        rows += [(len(rows) + k, f"http://{host}.example/{k}", f"<ul><{t}>ad {k}</{t}>{menu}<{s}>story {k}</{s}></ul>") for k, (t, s) in enumerate(["bi", "iu", "ub"])]
    got = wrapper.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert len(got) == 6
    for r in got:
        k = r.page_id % 3
        assert (r.content, r.n_template) == (f"ad {k}\nstory {k}", 10 if r.host.startswith("narrow") else 1100)


# -- 2, 4 scale -------------------------------------------------------------------------------------------------------------------------


def test_versions_of_a_large_group(spark):
    """One group over many ranges: each document meets the one before it, whatever range that is in."""
    ids = list(range(0, 9000, 3))
    random.Random(1).shuffle(ids)
    df = spark.createDataFrame([(i, "s" if i % 2 else None, "en", 7) for i in ids], "id long, source string, lang string, first long")
    got = sorted((r.new, r.old) for r in iblt.version_pairs(df).collect())
    want = []
    for parity in (0, 1):
        own = sorted(i for i in ids if i % 2 == parity)
        want += list(zip(own[1:], own))
    assert got == sorted(want)


def test_sketch_slices_are_bounded_by_bytes():
    assert iblt.slice_rows(36) > 1000 and iblt.slice_rows(10**6) == 1
    assert all(iblt.slice_rows(c) * c * iblt.CELL.itemsize <= max(iblt.SLICE_BYTES, c * iblt.CELL.itemsize) for c in (36, 999, 147456, 10**7))


def test_components_of_hubs_and_paths(spark):
    hub = [(0, i) for i in range(1, 3000)]
    path = [(10_000 + i, 10_001 + i) for i in range(300)]
    df = spark.createDataFrame(hub + path + [(2999, 4000), (4000, 4001)], "a long, b long")
    got = {r.node: r.root for r in minhash.components(df).collect()}
    assert all(got.get(i, i) == 0 for i in [*range(3000), 4000, 4001]) and all(got.get(10_000 + i, 10_000 + i) == 10_000 for i in range(301))
    with pytest.raises(RuntimeError):
        minhash.components(df, limit=1)


def test_components_of_many_rounds_stay_fast(spark):
    """A long path with numbers in bad order takes many rounds; each costs as much as the first, whatever the optimiser takes sizes for."""
    import time

    order = list(range(4000))
    random.Random(5).shuffle(order)
    df = spark.createDataFrame([(min(p), max(p)) for p in zip(order, order[1:])], "a long, b long")
    begun = time.time()
    assert {r.root for r in minhash.components(df).collect()} == {0} and time.time() - begun < 100


# -- 6 folding --------------------------------------------------------------------------------------------------------------------------


def test_both_sides_fold_alike(spark):
    items = ["ΟΔΥΣΣΕΥΣ ΣΟΦΟΣ ΑΝΗΡ ΠΟΛΛΑΣ ΟΔΟΥΣ ΕΙΔΕ ΚΑΙ ΝΗΣΟΥΣ ΚΑΙ ΛΑΟΥΣ ΤΕ ΤΟΥΣ ΜΕΓΑΛΟΥΣ", "İSTANBUL KIRK IŞIK İLE İYİ GÜNLER DİLER BÜTÜN İNSANLARA HER YENİ YILDA TEKRAR", "un café très décidé où l'élève a goûté la crème brûlée à Nîmes cet été"]
    import unicodedata as U

    docs = []
    for k, t in enumerate(items):
        docs += [(10 * k, t), (10 * k + 1, t.lower()), (10 * k + 2, U.normalize("NFD", t)), (10 * k + 3, U.normalize("NFC", t).lower()), (10 * k + 4, U.normalize("NFD", t.lower()))]
    docs.append((99, "nothing of the kind"))
    got = {(r.doc_id, r.item_id) for r in decontaminate.matches(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(list(enumerate(items)), "item_id long, text string")).collect()}
    assert got == {(10 * k + j, k) for k in range(3) for j in range(5)}


# -- 7 mixing ---------------------------------------------------------------------------------------------------------------------------


def brute_fill(total, parts):
    """Water filling in exact fractions: children that would overflow are filled one by one."""
    got, live = [Fraction(0)] * len(parts), [i for i, (w, c) in enumerate(parts) if w > 0 and c > 0]
    left = Fraction(min(total, sum(c for w, c in parts if w > 0)))
    while live and left > 0:
        whole = sum(Fraction(parts[i][0]) for i in live)
        over = [i for i in live if left * Fraction(parts[i][0]) / whole >= parts[i][1]]
        if not over:
            for i in live:
                got[i] = left * Fraction(parts[i][0]) / whole
            break
        for i in over:
            got[i] = Fraction(parts[i][1])
        left -= sum(parts[i][1] for i in over)
        live = [i for i in live if i not in over]
    return got


def test_mixing_query_recomputed(spark):
    """Budgets by exact water filling down the tree, prefixes by sorting each leaf."""
    docs = read(spark, "documents").select("doc_id", "text", "lang", "source", F.xxhash64(F.lit(7), "doc_id").alias("h")).collect()
    leaf, tokens = {}, {}
    for r in docs:
        m = re.search("[0-9]+", r.source or "")
        leaf[r.doc_id] = (f"domain{int(m.group()) % 5 if m else 0}" if r.source is not None else "(none)", r.lang or "(none)", r.source or "(none)")
        tokens[r.doc_id] = len(re.findall(r"[^ \t\n\r\f]+", r.text or ""))
    supply = Counter()
    for i, p in leaf.items():
        supply[p] += tokens[i]
    weights = {(f"domain{d}", x): w for d in range(5) for x, w in mixing.LANG_WEIGHTS.items()}

    def down(path, budget):
        kids = sorted({p[: len(path) + 1] for p in supply if p[: len(path)] == path}) if len(path) < 3 else []
        if not kids:
            return {path: budget}
        rooms = [mixing.MAX_EPOCHS * sum(n for p, n in supply.items() if p[: len(k)] == k) for k in kids]
        out = {}
        for k, b in zip(kids, brute_fill(budget, [(weights.get(k, 1.0), r) for k, r in zip(kids, rooms)])):
            out |= down(k, b)
        return out

    exact, slack = down((), sum(supply.values())), 5
    by = defaultdict(list)
    for r in docs:
        by[leaf[r.doc_id]].append((r.h & MASK, r.doc_id))
    got = {r.doc_id: r for r in mixing.op7_mixing_budgets(spark, SF).collect()}
    assert len(got) == len(docs) and all((r.domain, r.lang, r.source, r.tokens) == (*leaf[i], tokens[i]) for i, r in got.items())
    for p, members in by.items():
        taken = sum(got[i].copies * tokens[i] for _, i in members)
        epochs = min(got[i].copies for _, i in members)
        more = [got[i].copies - epochs for _, i in sorted(members)]
        assert more == sorted(more, reverse=True) and set(more) <= {0, 1}, p  # whole epochs and a prefix
        after = next((tokens[i] for m, (_, i) in zip(more, sorted(members)) if not m), None)
        assert taken <= exact[p] + slack, p
        assert after is None or taken + after > exact[p] - slack, p  # the next document would not have fitted


def test_budgets_of_many_leaves_are_linear():
    import time

    supply = {(f"d{i % 5}", f"l{i % 7}", f"s{i}"): 1 + i % 97 for i in range(60_000)}
    begun = time.time()
    got = mixing.budgets(supply, sum(supply.values()), {("d1",): 2.0})
    assert time.time() - begun < 10 and sum(got.values()) == sum(supply.values()) and all(got[p] <= 4 * n for p, n in supply.items())


# -- 8 licences -------------------------------------------------------------------------------------------------------------------------


def variants(text: str) -> list[str]:
    one = " ".join(text.split())
    return [text, textwrap.fill(one, 60), "Copyright (c) 2012-2024 Jane Roe and the Exampleproject contributors\n\n" + text, "\n".join(" * " + x for x in textwrap.wrap(one, 75)), one.upper()]


def matcher_at(share: float, n: int) -> licenses.Matcher:
    v = len(licenses.Matcher(licenses.TEMPLATES).vocab)
    return licenses.Matcher(licenses.TEMPLATES, np.full(v, share * n), n)


@pytest.mark.parametrize("share, n", [(0.3, 10_000), (0.005, 10_000), (0.0, 100), (0.3, 10**9), (1e-6, 10**9), (1.0, 50)])
def test_real_licence_files_count_whatever_the_corpus(share, n):
    m = matcher_at(share, n)
    for name, text in licenses.FULL:
        tok = textkern.Tokens(pa.array(variants(text)))
        top, which = m.best(tok.hash, tok.doc, 5, licenses.WHOLE)
        assert [licenses.TEMPLATES[i][0] if i >= 0 else None for i in which] == [name] * 5, (name, top)


def test_licence_texts_of_other_projects():
    """Files that other projects ship, none of them a template word for word."""
    place, m = Path(pyspark.__file__).parent / "licenses", matcher_at(0.02, 100_000)
    for file, name in {"mustache": "MIT", "respond": "MIT", "py4j": "BSD-3-Clause", "cloudpickle": "BSD-3-Clause", "bootstrap": "MIT"}.items():
        path = place / f"LICENSE-{file}.txt"
        if path.exists():
            tok = textkern.Tokens(pa.array([path.read_text()]))
            top, which = m.best(tok.hash, tok.doc, 1, licenses.WHOLE)
            assert which[0] >= 0 and licenses.TEMPLATES[which[0]][0] == name, (file, top)


def test_headers_anywhere(spark):
    rng = random.Random(14)
    vocab = ["".join(rng.choice("bdgklmnprstvz") + rng.choice("aeiou") for _ in range(3)) for _ in range(400)]
    prose = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    gpl = dict(licenses.HEADERS[::-1])["GPL-2.0"]
    rows = [
        (1, prose(40) + " released under the MIT license by its author " + prose(40)), (2, prose(60) + "\n" + textwrap.fill(gpl, 30) + "\n" + prose(60)),
        (3, "// SPDX-License-Identifier: (MIT OR Apache-2.0)\n" + prose(80)), (4, prose(300)), (5, "license version " + prose(100)), (6, prose(50) + "\nThis work is licensed under a Creative Commons\nAttribution-ShareAlike 4.0 International License.\n"),
        (7, textwrap.fill(dict(licenses.FULL)["MIT"], 50)), (8, prose(3000) + "\n" + dict(licenses.HEADERS)["MPL-2.0"]),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("where_", F.concat(F.lit("/r"), F.col("doc_id"), F.lit("/x.c")))
    got = {r.doc_id: (r.licence, r.how) for r in licenses.scan(df, path=F.col("where_")).collect()}
    want = {1: "MIT", 2: "GPL-2.0", 3: "MIT OR Apache-2.0", 4: None, 5: None, 6: "CC-BY-SA-4.0", 7: "MIT", 8: "MPL-2.0"}
    assert got == {i: (x, "none" if x is None else "file" if i == 7 else "header") for i, x in want.items()}


def test_licence_query_recomputed(spark):
    """Every line and window of every document against every header, and whole documents against all, in plain Python; then the nearest file upwards."""
    docs = read(spark, "documents").collect()
    words = lambda t: re.findall(r"[0-9a-z_\x80-\U0010ffff]+", t.lower())
    templates = [(n, Counter(words(t))) for n, t in licenses.TEMPLATES]
    vocab = set().union(*(c for _, c in templates))
    df, big = Counter(), len(docs)
    for r in docs:
        df.update(set(words(r.text or "")) & vocab)
    weight = lambda w: math.log((1 + big) / (1 + df[w])) + 1 if w in vocab else math.log(1 + big) + 1
    units = []
    for _, c in templates:
        v = {w: k * weight(w) for w, k in c.items()}
        size = math.sqrt(sum(x * x for x in v.values()))
        units.append({w: x / size for w, x in v.items()})
    heads = [i for i, (_, c) in enumerate(templates) if sum(c.values()) <= licenses.HEADER_WORDS]
    by_word = defaultdict(set)
    for i in range(len(templates)):
        for w in units[i]:
            by_word[w].add(i)

    def best(ws, only):
        c = Counter(ws)
        v = {w: k * weight(w) for w, k in c.items()}
        size = math.sqrt(sum(x * x for x in v.values())) or 1.0
        near = set().union(*(by_word[w] for w in v)) if v else set()
        return max(((sum(x * units[i].get(w, 0.0) for w, x in v.items()) / size, -i) for i in only if i in near), default=(0.0, 1))

    own = {}
    for r in docs:
        text = r.text or ""
        ws = words(text)
        full = best(ws, range(len(templates)))
        if full[0] >= licenses.WHOLE:
            own[r.doc_id] = (licenses.TEMPLATES[-full[1]][0], True, full[0])
            continue
        top = max((best(words(x), heads) for x in text.split("\n")), default=(0.0, 1))
        rare = [w in vocab and weight(w) > 1.2 for w in ws]  # a window without any word that few documents have can't reach a header
        for size in {sum(templates[i][1].values()) for i in heads}:
            for i in range(len(ws) - size + 1):
                if sum(rare[i : i + size]) >= 2:
                    top = max(top, best(ws[i : i + size], heads))
        if top[0] >= licenses.HEADER:
            own[r.doc_id] = (licenses.TEMPLATES[-top[1]][0], False, top[0])
    path = {r.doc_id: f"/{r.source}/{r.lang}/{r.doc_id // 4096}/{r.doc_id // 64}/{r.doc_id}" if r.source and r.lang else None for r in docs}
    files = {}
    for i, (name, is_file, cos) in sorted(own.items()):
        if is_file and path[i]:
            d = path[i].rsplit("/", 1)[0]
            files[d] = max(files.get(d, (0, 0, "")), (round(cos, 9), -i, name))
    got = {r.doc_id: r for r in licenses.op8_licence_scan(spark, SF).collect()}
    assert set(got) == set(path)
    for i, r in got.items():
        if i in own:
            assert (r.licence, r.how, r.from_doc_id) == (own[i][0], "file" if own[i][1] else "header", i) and abs(r.cosine - own[i][2]) < 1e-6, (r, own[i])
            continue
        d = (path[i] or "").rsplit("/", 1)[0]
        while d and d not in files:
            d = d.rsplit("/", 1)[0]
        assert (r.licence, r.from_doc_id) == ((files[d][2], -files[d][1]) if d else (None, None)), r


# -- 9 wide ids -------------------------------------------------------------------------------------------------------------------------


def test_round_trip_of_ids_beyond_16_bits(spark, tmp_path):
    path = tmp_path / "wide.tiktoken"
    pairs = [bytes([a, b]) for a in b"abcdefgh " for b in b"abcdefgh "]
    lines = [(bytes([b]), 150_000 + b) for b in range(256)] + [(p, 200_000 + k) for k, p in enumerate(pairs)]
    path.write_bytes(b"\n".join(base64.b64encode(t) + b" " + str(i).encode() for t, i in lines))
    rng = random.Random(2)
    docs = [(i, " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 7))) for _ in range(rng.randint(0, 90)))) for i in range(40)] + [(40, None), (None, "ab"), (41, "é£")]
    enc = huffman.encode(spark.createDataFrame(docs, "doc_id long, text string"), vocabulary=str(path), block=8)
    e = huffman.encoder(path.read_bytes())
    key = lambda x: (x[0] is None, x[0] or 0)
    got = sorted(((r.doc_id, list(r.ids)) for r in huffman.decode(enc, block=8).collect()), key=key)
    assert got == sorted(((i, e.encode_ordinary(t) if t else []) for i, t in docs), key=key) and max(map(max, (x for _, x in got if x))) > 65_535


def test_long_codes_round_trip():
    lengths = np.zeros(70_000, np.uint8)
    lengths[:24] = np.arange(1, 25)
    lengths[23] = 23
    codes, rng = huffman.canonical(lengths), np.random.default_rng(0)
    rows = [rng.integers(0, 24, n).astype(np.uint32) for n in (0, 1, 50, 333)]
    payload, bits, offsets = huffman.pack(rows, codes, lengths, 16)
    back = huffman.Decoder(lengths)(payload, [len(r) for r in rows], offsets, 16)
    assert all((a == b).all() and len(a) == len(b) for a, b in zip(rows, back))
    many = np.ones(5, np.int64)
    assert huffman.code_lengths(many, 2).max() == 3  # five ids need three bits


# -- odd input --------------------------------------------------------------------------------------------------------------------------

CLASHES = "id node key hi lo root y h at n chunk first final spans gone lines bytes place tokens edge rest epochs path host page kind licence cosine is_file dir home f item s windows score toxic margin keep _gone _again _mix_row _mix_id _mix_hash _mix_tokens _mix_lang _mix_copies last whole r t piece new old cells ids places upto slots part scaffold layout fixed varying".split()


@pytest.fixture(scope="module")
def odd(spark):
    rng = random.Random(30)
    prose = lambda n: " ".join("".join(rng.choice("bdgklmnprstvz") + rng.choice("aeiou") for _ in range(3)) for _ in range(n))
    texts = [prose(60) for _ in range(6)]
    rows = [(i, t, "en", "src1", 1) for i, t in enumerate(texts)] + [(0, texts[0], "en", "src1", 1)] * 2 + [(0, texts[1], "en", "src1", 1)]
    rows += [(None, None, None, None, None), (None, texts[2], None, None, None), (None, texts[2], None, None, None), (20, None, None, "src2", None), (21, "", "de", None, None), (22, " \n\n ", "de", "src2", 1)]
    rows += [(23, prose(80_000), "en", "src3", 1), (24, "x" * 400_000, "en", "src3", 1), (25, "\n" * 50_000, "en", "src3", 1), (26, texts[3], "en", "src1", 1), (27, "\n".join([texts[4]] * 40), "fr", "src3", 1)]
    df = spark.createDataFrame(rows, SCHEMA)
    for c in CLASHES:
        df = df.withColumn(c, F.lit("clash"))
    labels = spark.createDataFrame([(i, i % 2, int(i == 1)) for i in range(6)] + [(0, 1, 1), (20, 1, 1), (None, 1, 0), (1, 1, None)], "doc_id long, quality int, toxic int")
    items = spark.createDataFrame([(0, texts[3]), (1, None), (2, ""), (0, texts[3]), (None, "a b")], "item_id long, text string")
    return df.cache(), labels, items, len(rows)


def stages(labels, items):
    return {
        "toxicity": lambda d: toxicity.keep_clean(d, labels), "near_duplicates": minhash.dedup, "decontamination": lambda d: decontaminate.remove(d, items),
        "mixing": lambda d: mixing.mixed(d, temper=0.9), "token_output": huffman.encode,
    }


def operators(labels, items):
    return {
        "iblt": iblt.differences, "toxicity": lambda d: toxicity.classify(d, labels), "minhash": minhash.groups, "lines": lambda d: linededup.dedup_lines(d, whole=True), "chunks": linededup.dedup_lines,
        "benchmark": lambda d: decontaminate.matches(d, items), "mixing": mixing.copies, "licences": licenses.scan, "tokens": huffman.encode, "quality": lambda d: quality.classify(d, labels),
    }


@pytest.mark.parametrize("name", ["iblt", "toxicity", "minhash", "lines", "chunks", "benchmark", "mixing", "licences", "tokens", "quality"])
def test_odd_input(odd, name):
    df, labels, items, n = odd
    run = operators(labels, items)[name]
    got = run(df).collect()
    if name in ("toxicity", "lines", "chunks", "mixing", "licences", "quality"):
        assert len(got) == n
    if name == "tokens":
        assert len(got) == n + 1
    if name == "minhash":
        assert {tuple(r.doc_ids) for r in got} >= {(3, 26)} and all(None not in r.doc_ids for r in got)
    if name == "benchmark":
        assert {(r.doc_id, r.item_id) for r in got} == {(3, 0), (26, 0)}
    if name in ("toxicity", "quality"):
        by = defaultdict(set)
        for r in got:
            by[r.doc_id].add(r[1])
        assert len(by[0]) <= 2 and len(by[20] | by[21]) == 1
        again = run(df.orderBy(F.rand(3))).collect()
        assert sorted(map(str, again)) == sorted(map(str, got))  # the order of rows and of labels decides nothing
    empty = run(df.limit(0)).collect()
    assert empty == [] or name == "tokens" and len(empty) == 1


@pytest.mark.parametrize("name", ["toxicity", "near_duplicates", "decontamination", "mixing", "token_output"])
def test_odd_input_of_stages(odd, name):
    df, labels, items, n = odd
    run = stages(labels, items)[name]
    out = run(df)
    got = out.collect()
    if name == "token_output":
        assert len(got) == n + 1
    else:
        assert out.columns == df.columns and all(r._gone == "clash" and r._mix_row == "clash" for r in got)
        none = [r for r in got if r.doc_id is None]
        assert len(none) >= 3
    if name == "near_duplicates":
        assert Counter(r.doc_id for r in got)[0] == 1 and 26 not in {r.doc_id for r in got}
    if name == "decontamination":
        assert {3, 26} & {r.doc_id for r in got} == set() and len(got) == n - 2
    if name == "mixing":
        assert {(r.doc_id, r.text) for r in got} == {(r.doc_id, r.text) for r in df.collect()}
    assert len(run(df.limit(0)).collect()) == (1 if name == "token_output" else 0)


def test_labels_that_contradict_train_nothing(spark, odd):
    df, *_ = odd
    labels = spark.createDataFrame([(0, 1, 1), (0, 0, 0), (1, 1, 1), (1, 1, 1), (2, 0, 0)], "doc_id long, quality int, toxic int")
    got = [(r.id, r.y) for r in toxicity.labelled(df, labels, "toxic", 10).select("id", "y").distinct().collect()]
    assert sorted(got) == [(1, 1), (2, 0)]


def test_training_is_bounded_in_bytes(spark):
    rows = [(i, i % 2, bytes(1000)) for i in range(50)] + [(3, 1, bytes(1000))]
    df = spark.createDataFrame(rows, "id long, y int, places binary")
    assert toxicity.bounded(df, 10_500).count() == 10 and toxicity.bounded(df).count() == 50


def test_wrapper_odd_input(spark):
    page = "<ul><li>Home</li></ul><p>{}</p>"
    rows = [(i, f"http://a.example/{i}", page.format(f"s{i}")) for i in range(4)] * 2 + [(0, "http://a.example/x", page.format("again")), (None, None, None), (9, None, None), (10, "", ""), (11, "::bad::", "<p>x"), (12, "http://a.example/long", page.format("word " * 200_000))]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    for c in CLASHES:
        df = df.withColumn(c, F.lit("clash"))
    got = wrapper.extract(df).collect()
    assert len(got) == len(rows) - 1 and Counter(r.page_id for r in got)[0] == 3
    assert all("Home" not in r.content for r in got if r.host == "a.example") and all(r.content == "" for r in got if r.page_id in (9, 10))
    assert wrapper.extract(df.limit(0)).collect() == []


