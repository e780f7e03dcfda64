"""Operators against brute force on small fixtures, and the defined results of odd input."""

from __future__ import annotations

import itertools
import random
import re

import numpy as np
import pyarrow as pa
import pytest

from linkloom.llm import decontaminate, huffman, iblt, licenses, linededup, minhash, mixing, quality, textkern, toxicity, wrapper

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
VOCAB = [a + b + d + c for d in ("ro", "ve", "zu", "pi", "sa", "ge", "to") for a in ("ba", "do", "ki", "lu", "me") for b in ("ra", "ti", "no", "su") for c in ("n", "l", "st", "m", "k")]


def words(rng: random.Random, n: int) -> str:
    return " ".join(rng.choice(VOCAB) for _ in range(n))


@pytest.fixture(scope="module")
def corpus():
    """Random texts, copies, near copies, odd rows."""
    rng = random.Random(3)
    rows, near = [], []
    for i in range(60):
        rows.append((i, words(rng, rng.randint(40, 120)), rng.choice(["en", "de"]), f"src{i % 4}", 0))
    for i in range(60, 80):
        base = rng.randrange(60)
        w = rows[base][1].split()
        for _ in range(2):
            w[rng.randrange(len(w))] = rng.choice(VOCAB) + "x"
        rows.append((i, " ".join(w), "en", "src9", 0))
        near.append((base, i))
    rows += [(80, rows[5][1], "en", "src0", 0), (80, rows[5][1], "en", "src0", 0), (81, None, "en", None, None), (82, "", None, "src1", 0), (None, rows[7][1], "en", "src1", 0), (83, "... !!!", "en", "src1", 0)]
    rows.append((84, words(rng, 60_000), "en", "src2", 0))
    return rows


@pytest.fixture(scope="module")
def docs(spark, corpus):
    """With further columns whose names the operators use inside."""
    df = spark.createDataFrame(corpus, SCHEMA)
    for c in ("id", "node", "key", "hi", "lo", "root", "y", "h", "at", "tokens", "edge", "rest", "epochs", "path", "host", "page", "kind"):
        df = df.selectExpr("*", f"'clash' as {c}")
    return df


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


# -- kernel -----------------------------------------------------------------------------------------------------------------------------


def test_tokens_match_regex():
    texts = ["Ab c-d  É9\n_x", "", None, "a" * 5, "  ,; "]
    tok = textkern.Tokens(pa.array(texts, pa.string()))
    got = [tok.data[s:e].tobytes().decode() for s, e in zip(tok.starts, tok.ends)]
    assert got == [w for t in texts for w in re.findall(r"[^\W]+", (t or "").lower())]
    assert list(tok.count) == [len(re.findall(r"\w+", t or "")) for t in texts]


def test_span_hash_depends_on_bytes_only():
    a, b = (textkern.Tokens(pa.array([t])) for t in ("one two three two", "xx two"))
    assert a.hash[1] == a.hash[3] == b.hash[1] and len(set(a.hash.tolist())) == 3


# -- 1 wrapper --------------------------------------------------------------------------------------------------------------------------


def brute_match(a, b):
    """Weight of the best alignment by trying every order-keeping choice of children."""
    w = 2 + (1 if a.text and a.text == b.text else 0)
    best = 0
    for k in range(min(len(a.kids), len(b.kids)) + 1):
        for x in itertools.combinations(a.kids, k):
            for y in itertools.combinations(b.kids, k):
                if all(p.tag == q.tag for p, q in zip(x, y)):
                    best = max(best, sum(brute_match(p, q) for p, q in zip(x, y)))
    return w + best


def test_tree_matching_is_best():
    rng = random.Random(1)

    def tree(depth):
        n = wrapper.Node(rng.choice("ab"))
        n.text = rng.choice(["", "x", "y"])
        n.kids = [tree(depth - 1) for _ in range(rng.randint(0, 3))] if depth else []
        return n

    for _ in range(60):
        a, b = tree(2), tree(2)
        a.tag = b.tag = "r"
        for t in (a, b):
            for i, n in enumerate(wrapper.walk(t)):
                n.no = i
        weight, pairs = wrapper.match(a, b)
        assert weight == brute_match(a, b)
        na, nb = list(wrapper.walk(a)), list(wrapper.walk(b))
        assert weight == sum(2 + (1 if na[i].text and na[i].text == nb[j].text else 0) for i, j in pairs)


def test_wrapper_finds_template(spark):
    page = "<html><script>var a='</p>';</script><ul><li>Home</li><li>About</li></ul><p>{}</p><footer>&copy; us</footer><p>unclosed"
    rows = [(i, f"http://h.example/{i}", page.format(f"story {i}")) for i in range(6)]
    rows += [(7, "http://lone.example/", page.format("x")), (8, None, None), (None, "http://h.example/9", "<p>n</p>"), (9, "http://h.example/x", "")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "'c' host", "'c' slots", "'c' fixed")
    got = {r.page_id: r for r in wrapper.extract(df).collect()}
    assert set(got) == {0, 1, 2, 3, 4, 5, 7, 8, 9}
    assert got[3].content.split("\n")[0] == "story 3" and "Home" not in got[3].content and "us" not in got[3].content
    assert "Home" in got[7].content and got[7].n_template == 0
    assert got[8].content == "" and got[9].content == ""
    assert wrapper.extract(df.limit(0)).count() == 0


def test_copies_and_varying_slots_are_no_template(spark):
    """Texts met on few pages each are content, whether by twins, equal copies or short slots; a few that take turns are template."""
    rng = random.Random(21)
    menus, dates = [words(rng, 3) for _ in range(6)], [words(rng, 2) for _ in range(150)]
    page = "<ul><li>{}</li></ul><i>{}</i><h1>{}</h1><p>{}</p>"
    rows = []
    for i in range(150):  # each story twice under other menus, and every tenth a third time unchanged
        story = (words(rng, 4), words(rng, 30))
        two = [page.format(menus[k], dates[(i + 7 * k) % 150], *story) for k in (i % 6, (i + 1) % 6)]
        rows += [(len(rows) + k, f"http://h.example/{i}?{k}", h) for k, h in enumerate(two + two[:1] * (i % 10 == 0))]
    rows += [(len(rows) + k, f"http://copy.example/{k}", page.format("a", "b", "c", "d")) for k in range(5)]
    got = wrapper.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert len(got) == len(rows)
    for r in got:
        assert (r.n_texts, r.n_template) == ((4, 1) if r.host == "h.example" else (4, 0)), r
        assert not set(r.content.split("\n")) & set(menus)


def test_unlike_first_page_costs_no_template(spark):
    """A null, empty, erroneous or partial first page, and a second layout, leave every template text found."""
    menu = "<html><body><nav><ul><li>Home</li><li>News</li><li>About</li></ul></nav><h1>{0}</h1><p>{0} tale</p><footer>Imprint</footer></body></html>"
    shop = "<html><body><table><tr><td>Cart</td><td>Till</td></tr></table><div><b>Price</b><i>{0}</i></div></body></html>"
    odd = {"a": None, "b": "", "c": "<html><body><h1>404</h1><p>gone</p></body></html>", "d": menu.format("first").replace("<li>About</li>", "").replace("<footer>Imprint</footer>", "")}
    rows = []
    for host, html in odd.items():
        rows.append((len(rows), f"http://{host}.example/", html))
        for k in range(7):
            rows.append((len(rows), f"http://{host}.example/{k}", menu.format(f"story {k}")))
            rows.append((len(rows), f"http://{host}.example/shop{k}", shop.format(f"item {k}")))
    got = {r.page_id: r.content for r in wrapper.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert set(got) == {i for i, *_ in rows}
    for i, url, html in rows:
        if html and "story" in html:
            assert got[i] == "story {0}\nstory {0} tale".format(url[-1])
        elif html and "item" in html:
            assert got[i] == f"item {url[-1]}"


# -- 2 sketches -------------------------------------------------------------------------------------------------------------------------


def test_sketch_peels_and_retries(spark, docs, empty):
    rng = random.Random(5)
    base = [words(rng, 5) for _ in range(300)]
    rows = []
    for v in range(6):
        lines = ["Title"] + [x for x in base if rng.random() < 0.8] + [words(rng, 4) for _ in range(v * 15)] + ["", base[0], base[0]]
        rows.append((v, "\n".join(lines), "en", "src0", 0))
    rows += [(10, None, "en", "src0", 0), (11, "\n \n", "en", "src0", 0), (None, "Title\nx", "en", "src0", 0)]
    got = {r.doc_id: r for r in iblt.differences(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert set(got) == {1, 2, 3, 4, 5} and max(r.cells for r in got.values()) > iblt.CELLS
    import hashlib

    def digs(t):
        return {int(hashlib.md5(x.encode()).hexdigest()[:15], 16) for x in t.split("\n") if x.strip(" ")}

    for v, r in got.items():
        a, b = digs(rows[v][1]), digs(rows[v - 1][1])
        assert (r.prev_doc_id, r.added, r.removed) == (v - 1, sorted(a - b), sorted(b - a))
    assert iblt.differences(empty).count() == 0
    iblt.differences(docs).collect()


# -- 3 and 10 classifiers ---------------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def labelled(spark):
    rng = random.Random(8)
    rows, labels = [], []
    for i in range(900):
        toxic, bad = i % 3 == 0, i % 4 == 0
        w = words(rng, 80).split()
        if toxic:
            for bad_word in rng.sample(["vile", "scumm", "crook", "fool"], 2):
                w[rng.randrange(80)] = bad_word
        text = " ".join(x + " ###" for x in w) if bad else " ".join(w).capitalize()
        rows.append((i, text, "en", "src0", 0))
        if i < 800:
            labels.append((i, 0 if bad else 1, int(toxic)))
    labels += [(801, None, None), (None, 1, 1)]
    rows += [(1500, None, "en", "src0", 0), (1501, "", "en", "src0", 0), (None, "vile fool", "en", "src0", 0)]
    return spark.createDataFrame(rows, SCHEMA), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_toxicity_on_held_out(labelled, empty):
    docs, labels = labelled
    got = {r.doc_id: r for r in toxicity.classify(docs, labels).collect()}
    assert len(got) == 903
    right = sum(got[i].toxic == (i % 3 == 0) for i in range(800, 900))
    assert right >= 97 and not got[1500].toxic and not got[1501].toxic and got[None].toxic
    kept = {r.doc_id for r in toxicity.keep_clean(docs.selectExpr("*", "1 as score"), labels).collect()}
    assert kept == {i for i, r in got.items() if not r.toxic}
    assert toxicity.classify(empty, labels).count() == 0
    assert not any(r.toxic for r in toxicity.classify(docs, labels.limit(0)).collect())


def test_ftrl_is_sparse_and_matches_scalar_updates():
    rng = np.random.default_rng(0)
    rows = [np.unique(rng.integers(0, 50, 8)) for _ in range(60)]
    y = np.array([int(3 in r) for r in rows])
    w, bias = toxicity.fit_ftrl(rows, y, epochs=2, l1=1.5)
    z, n, bz, bn, b = {}, {}, 0.0, 0.0, 0.0

    def weight(i):
        zi = z.get(i, 0.0)
        return 0.0 if abs(zi) <= 1.5 else (np.sign(zi) * 1.5 - zi) / ((toxicity.BETA + np.sqrt(n.get(i, 0.0))) / toxicity.ALPHA + toxicity.L2)

    for _ in range(2):
        for r, t in zip(rows, y):
            ws = {i: weight(i) for i in r}
            g = 1 / (1 + np.exp(-(sum(ws.values()) + b))) - t
            for i in r:
                s = (np.sqrt(n.get(i, 0.0) + g * g) - np.sqrt(n.get(i, 0.0))) / toxicity.ALPHA
                z[i], n[i] = z.get(i, 0.0) + g - s * ws[i], n.get(i, 0.0) + g * g
            bz += g - (np.sqrt(bn + g * g) - np.sqrt(bn)) / toxicity.ALPHA * b
            bn += g * g
            b = -bz / ((toxicity.BETA + np.sqrt(bn)) / toxicity.ALPHA)
    assert np.allclose([weight(i) for i in range(50)], w[:50]) and np.isclose(b, bias) and (w != 0).sum() < 50


def test_quality_on_held_out(labelled, empty):
    docs, labels = labelled
    got = {r.doc_id: r for r in quality.classify(docs, labels).collect()}
    assert sum(got[i].keep == (i % 4 != 0) for i in range(800, 900)) >= 98 and len(got) == 903
    assert quality.classify(empty, labels).count() == 0
    assert all(r.keep for r in quality.classify(docs, labels.limit(0)).collect())


def test_dual_descent_reaches_the_primal_optimum():
    rng = np.random.default_rng(1)
    rows = [np.unique(rng.integers(0, 40, 6)) for _ in range(80)]
    y = np.array([int(r.min() < 4) for r in rows])
    r = quality.log_ratios(rows, y)
    w, b = quality.fit_hinge(rows, y, r, cost=1.0, epochs=300)

    def loss(w, b):
        m = [(1 if t else -1) * (w[a] @ (r[a] / np.linalg.norm(r[a])) + b) for a, t in zip(rows, y)]
        return 0.5 * (w @ w + b * b) + sum(max(0.0, 1 - x) for x in m)

    base = loss(w, b)
    for _ in range(300):
        d = np.zeros(quality.PLACES)
        d[:40] = rng.normal(0, 0.05, 40)
        assert loss(w + d, b + rng.normal(0, 0.05)) >= base - 1e-3


# -- 4 near duplicates ------------------------------------------------------------------------------------------------------------------


def brute_groups(sigs: dict[int, tuple[int, int]], radius: int) -> tuple[set, dict[int, int]]:
    pairs = {(a, b) for a, b in itertools.combinations(sorted(sigs), 2) if bin(sigs[a][0] ^ sigs[b][0]).count("1") + bin(sigs[a][1] ^ sigs[b][1]).count("1") <= radius}
    root = {i: i for i in sigs}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in pairs:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    return pairs, {i: find(i) for i in sigs}


def noisy_signatures(spread: int, n: int = 120) -> dict[int, tuple[int, int]]:
    """Signatures around a few centres, many near the radius, with every bit in play."""
    rng = random.Random(spread)
    out, centres = {}, [rng.getrandbits(128) for _ in range(4)]
    for i in range(n):
        x = rng.choice(centres)
        for b in rng.sample(range(128), rng.randint(0, spread)):
            x ^= 1 << b
        out[i] = (x >> 64, x & (1 << 64) - 1)
    return out


@pytest.mark.parametrize("spread", [6, 10, 16])
def test_hamming_join_finds_all_pairs_and_groups(spark, spread):
    sigs = noisy_signatures(spread)
    pairs, roots = brute_groups(sigs, minhash.RADIUS)
    signed = [(i, h - (1 << 64) if h >> 63 else h, x - (1 << 64) if x >> 63 else x) for i, (h, x) in sigs.items()]
    df = spark.createDataFrame(signed, "id long, hi long, lo long")
    assert {(r.a, r.b) for r in minhash.hamming_pairs(df).collect()} == pairs
    nodes = df.withColumnRenamed("id", "node")
    for bits in (0, 3):
        got = {r.node: r.root for r in minhash.components(minhash.bucket_edges(minhash.filed(nodes, bits), bits)).collect()}
        assert {i: got.get(i, i) for i in sigs} == roots


@pytest.mark.parametrize("radius", [4, 9, 14, 19])
def test_parts_hold_exactly_the_files(monkeypatch, radius):
    """All (key, node) of all parts are the files that each signature has, each once, however the work is cut."""
    sigs = noisy_signatures(12, 40)
    rows = np.array([(i, h, x) for i, (h, x) in sigs.items()], minhash.SIG)
    want = sorted((int(k), i) for i, row in enumerate(minhash.keys_of(rows["hi"], rows["lo"], radius)) for k in row)
    for bits, most in ((0, 10**6), (4, 10**6), (4, 50)):
        monkeypatch.setattr(minhash, "ROWS_TOGETHER", most)
        got = []
        for part in range(len(minhash.WIDTHS) << bits):
            c = part >> bits
            off = (minhash.chunk(rows["hi"], rows["lo"], c) >> np.uint32(minhash.WIDTHS[c] - bits)) ^ np.uint32(part & ((1 << bits) - 1))
            for key, some in minhash.expanded(rows[np.bitwise_count(off) <= minhash._reach(radius)], part, bits, radius):
                got += [(int(k) | c << 29, int(n)) for k, n in zip(key, some["node"])]
        assert sorted(got) == want


@pytest.mark.parametrize("spread", [10, 16])
def test_large_files_are_solved_exactly(spread):
    sigs = noisy_signatures(spread, 300)
    _, roots = brute_groups(sigs, minhash.RADIUS)
    hi, lo = (np.array([s[k] for s in sigs.values()], np.uint64) for k in (0, 1))
    edges = [(int(a), int(b)) for i, j in minhash._edges_of_bucket(hi, lo, minhash.RADIUS) for a, b in zip(i, j)]
    root = {i: i for i in sigs}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    assert {i: find(i) for i in sigs} == roots


def test_near_duplicates_of_a_corpus(docs, corpus, empty):
    got = minhash.groups(docs).collect()
    together = {(min(p), max(p)) for r in got for p in itertools.combinations(r.doc_ids, 2)}
    jaccard = {}
    sets = {i: set(t.lower().split()) for i, t, *_ in corpus if i is not None and t and re.search(r"\w", t)}
    for a, b in itertools.combinations(sets, 2):
        jaccard[a, b] = len(sets[a] & sets[b]) / len(sets[a] | sets[b])
    strong = {p for p, j in jaccard.items() if j >= 0.9}
    assert len(strong & together) >= 0.9 * len(strong) and all(jaccard[p] > 0.55 for p in together)
    assert all(r.n == len(r.doc_ids) and r.group_id == min(r.doc_ids) for r in got)
    kept = [r.doc_id for r in minhash.dedup(docs).collect()]
    gone = {i for r in got for i in r.doc_ids if i != r.group_id}
    assert sorted(x for x in kept if x is not None) == sorted({i for i, *_ in corpus if i is not None} - gone) and kept.count(None) == 1
    assert minhash.groups(empty).count() == 0 and minhash.dedup(empty).count() == 0


# -- 5 lines ----------------------------------------------------------------------------------------------------------------------------


def test_line_chunks_against_brute_force(spark, docs, empty):
    rng = random.Random(2)
    shared = ["\n".join(words(rng, 6) for _ in range(12)) for _ in range(3)]
    rows = []
    for i in range(30):
        lines = [words(rng, 5) for _ in range(rng.randint(3, 9))]
        lines.insert(rng.randrange(len(lines)), rng.choice(shared))
        rows.append((i, "\n".join(lines), "en", "src0", 0))
    rows += [(31, None, "en", "s", 0), (32, "", "en", "s", 0), (5, rows[5][1], "en", "s", 0), (None, rows[3][1], "en", "s", 0)]
    got = {}
    for r in linededup.dedup_lines(spark.createDataFrame(rows, SCHEMA)).collect():
        got.setdefault(r.doc_id, []).append(r)
    seen: dict[str, tuple] = {}
    plan = []
    for key, text in sorted({(linededup.NO_ID if i is None else i, t) for i, t, *_ in rows if t is not None}, key=lambda x: x[0]):
        _, at, n, _ = linededup.chunk_table(pa.array([text]))
        plan.append((key, text, list(zip(at, n))))
    expect = {}
    for key, text, cuts in plan:
        lines, drop = text.split("\n"), set()
        assert sum(n for _, n in cuts) == len(lines)
        for a, n in cuts:
            body = "\n".join(lines[a : a + n])
            if n >= linededup.MIN_LINES and seen.setdefault(body, (key, a)) != (key, a):
                drop |= set(range(a, a + n))
        expect[key] = "\n".join(x for i, x in enumerate(lines) if i not in drop)
    assert got.pop(31)[0].text is None
    for i, rs in got.items():
        assert all(r.text == expect[linededup.NO_ID if i is None else i] for r in rs)
    assert sum(r.removed_lines for rs in got.values() for r in rs) > 100
    assert linededup.dedup_lines(empty).count() == 0 and linededup.dedup_lines(docs).count() == docs.count()


def test_whole_passages_against_brute_force(spark, docs, empty):
    """Planted passages of 1 to 5 lines, alone and side by side: exactly the lines of repeated passages and chunks go."""
    rng = random.Random(12)
    shared = ["\n".join(words(rng, 60 // n + 1) for _ in range(n)) for n in (1, 2, 3, 4, 5) for _ in range(3)] + ["x" * 600, words(rng, 20)]
    rows = []
    for i in range(40):
        lines = [words(rng, rng.randint(2, 20)) for _ in range(rng.randint(2, 8))]
        for _ in range(rng.randint(1, 3)):
            lines.insert(rng.randrange(len(lines) + 1), rng.choice(shared))
        rows.append((i, "\n".join(lines), "en", "s", 0))
    rows += [(41, "\n".join(["one two three four five six seven eight nine ten"] * 30), "en", "s", 0), (5, rows[5][1], "en", "s", 0), (42, None, "en", "s", 0)]
    seen, expect = {}, {}
    for i, text in sorted({(i, t) for i, t, *_ in rows if t is not None}):
        lines, drop = text.split("\n"), set()
        _, at, n, _ = linededup.chunk_table(pa.array([text]))
        cuts = {(a, a + k) for a, k in zip(at.tolist(), n.tolist()) if k >= linededup.MIN_LINES}
        for a, b in sorted((a, b) for a in range(len(lines)) for b in range(a + 1, len(lines) + 1)):
            body = "\n".join(lines[a:b])
            if len(body.split()) > 50 or len(body) >= 500 or (a, b) in cuts:
                where = seen.setdefault(body, (i, a, b))
                if where[0] != i or where[2] <= a:
                    drop |= set(range(a, b))
        expect[i] = "\n".join(x for k, x in enumerate(lines) if k not in drop)
    got = {r.doc_id: r for r in linededup.dedup_lines(spark.createDataFrame(rows, SCHEMA), whole=True).collect()}
    assert got.pop(42).text is None and {i: r.text for i, r in got.items()} == expect
    for passage in shared[:-1]:
        assert sum(("\n" + t + "\n").count("\n" + passage + "\n") for t in expect.values()) <= 1
    assert linededup.dedup_lines(empty, whole=True).count() == 0 and linededup.dedup_lines(docs, whole=True).count() == docs.count()


# -- 6 benchmark ------------------------------------------------------------------------------------------------------------------------


def test_wu_manber_against_find():
    rng = random.Random(4)
    text = " " + " ".join(rng.choice(["a", "ab", "ba", "abba"]) for _ in range(4000)) + " "
    strings = [" " + " ".join(rng.choice(["a", "ab", "ba", "abba"]) for _ in range(rng.randint(1, 12))) + " " for _ in range(300)]
    assert decontaminate.Searcher(strings)(text) == {s for s in strings if s in text}


def test_decontamination(spark, docs, corpus, empty):
    rng = random.Random(6)
    items = [(i, words(rng, 30)) for i in range(5)] + [(6, "Short one"), (7, None), (8, ""), (None, "x y"), (9, "Short  ONE!")]
    rows = [(100, "pre " + items[0][1].upper().replace(" ", ", ") + " post", "en", "s", 0), (101, "x " + " ".join(items[1][1].split()[5:20]) + " y", "en", "s", 0), (102, "one short", "en", "s", 0), (103, "a short-one b", "en", "s", 0)]
    df = docs.select("doc_id", "text", "lang", "source", "n_chars").unionByName(spark.createDataFrame(rows, SCHEMA))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r.doc_id, r.item_id, r.windows) for r in decontaminate.matches(df, bench).collect()}
    assert got == {(100, 0, 18), (101, 1, 3), (103, 6, 1), (103, 9, 1)}
    assert {(r.doc_id, r.item_id, r.windows) for r in decontaminate.matches(df, bench, group=10).collect()} == got
    kept = decontaminate.remove(df, bench).collect()
    assert len(kept) == df.count() - 3
    assert decontaminate.matches(empty, bench).count() == 0 and decontaminate.matches(df, bench.limit(0)).count() == 0


# -- 7 mixing ---------------------------------------------------------------------------------------------------------------------------


def test_fill_keeps_caps_and_total():
    rng = random.Random(7)
    for _ in range(300):
        parts = [(rng.choice([0, 1, 2.5]), rng.randint(0, 50)) for _ in range(rng.randint(1, 6))]
        total = rng.randint(0, 150)
        got = mixing.fill(total, parts)
        assert all(0 <= g <= c for g, (_, c) in zip(got, parts)) and sum(got) == min(total, sum(c for w, c in parts if w > 0))
        free = [(g / w) for g, (w, c) in zip(got, parts) if w > 0 and g < c]
        assert not free or all(g / w <= min(free) + 1.01 for g, (w, c) in zip(got, parts) if w > 0 and g == c)


def test_every_leaf_gets_its_first_epoch():
    """Random trees with one hot leaf: whole tokens at three levels leave no leaf below its supply."""
    rng, short = random.Random(22), 0
    for _ in range(60):
        supply = {(f"d{rng.randrange(5)}", f"l{rng.randrange(4)}", f"s{k}"): rng.randint(500, 5000) for k in range(80)}
        hot = rng.choice(list(supply))
        supply[hot] *= 40
        share = {p: float(n) ** 0.9 for p, n in supply.items()}
        weights = {}
        for depth in (1, 2, 3):
            for p, x in share.items():
                weights[p[:depth]] = weights.get(p[:depth], 0.0) + x
        whole = sum(share.values())
        total = max(-int(-n * whole // share[p]) for p, n in supply.items())
        before = mixing.budgets(supply, total, weights)
        short += any(before[p] < n for p, n in supply.items())
        got = mixing.first_epochs(supply, total, weights)
        assert all(got[p] >= n for p, n in supply.items()) and sum(got.values()) <= total + 100
    assert short


def test_shortage_goes_to_siblings_first():
    supply = {("a", "x"): 10, ("a", "y"): 1000, ("b", "x"): 1000}
    assert mixing.budgets(supply, 400, {}, max_epochs=1) == {("a", "x"): 10, ("a", "y"): 190, ("b", "x"): 200}
    assert mixing.budgets({("a", "x"): 10, ("a", "y"): 20, ("b", "x"): 1000}, 400, {}, max_epochs=1) == {("a", "x"): 10, ("a", "y"): 20, ("b", "x"): 370}


def test_prefix_against_brute_force(spark, docs, empty):
    got = mixing.copies(docs, weights={("domain0",): 3.0}, total=9000, max_epochs=3).collect()
    _, leaves = mixing.plan(docs, weights={("domain0",): 3.0}, total=9000, max_epochs=3)
    by = {}
    for r in docs.select("doc_id", "text", *mixing.prepared(docs)).selectExpr("*", "xxhash64(7, doc_id) _h").collect():
        by.setdefault((r._mix_domain, r._mix_lang, r._mix_source), []).append((r._h & (1 << 64) - 1, -1 if r.doc_id is None else r.doc_id, r._mix_tokens))
    want = []
    for leaf in leaves.collect():
        cum = 0
        for h, i, n in sorted(by[leaf._mix_domain, leaf._mix_lang, leaf._mix_source]):
            cum += n
            want.append((i, leaf._leaf_epochs + (cum <= leaf._leaf_rest if leaf._leaf_rest else 0)))
    have = [(-1 if r.doc_id is None else r.doc_id, r._mix_copies) for r in got]
    tokens = {(-1 if r.doc_id is None else r.doc_id): r._mix_tokens for r in got}
    assert sorted(x for x in have if tokens[x[0]]) == sorted(x for x in want if tokens[x[0]])
    assert len(got) == docs.count()
    kept = mixing.mixed(docs, temper=0.9)
    assert kept.columns == docs.columns and kept.select("text").distinct().count() == docs.select("text").distinct().count()
    assert mixing.copies(empty).count() == 0 and mixing.mixed(empty, temper=0.9).count() == 0


# -- 8 licences -------------------------------------------------------------------------------------------------------------------------


def test_licences_and_inheritance(spark, docs, empty):
    rng = random.Random(9)
    rows = [
        ("/a/LICENSE", 1, "Released under the MIT License."), ("/a/b/c.txt", 2, words(rng, 50)), ("/a/b/LICENSE", 3, "Licensed under the Apache License, Version 2.0."),
        ("/a/d.txt", 4, words(rng, 30)), ("/z/e.txt", 5, words(rng, 30)), ("/z/f.txt", 6, words(rng, 400) + "\nThis work is licensed under the GNU General Public License, version 3.\n" + words(rng, 400)),
        ("/a/b/g.txt", 7, None), (None, 8, ""), ("/a/b/h.txt", 9, words(rng, 20) + "\nAll rights reserved."),
    ]
    df = spark.createDataFrame(rows, "where_ string, doc_id long, text string").selectExpr("*", "'c' path", "'c' licence", "'c' dir")
    from pyspark.sql import functions as F

    got = {r.doc_id: (r.licence, r.how, r.from_doc_id) for r in licenses.scan(df, path=F.col("where_")).collect()}
    assert got == {
        1: ("MIT", "file", 1), 2: ("Apache-2.0", "inherited", 3), 3: ("Apache-2.0", "file", 3), 4: ("MIT", "inherited", 1), 5: (None, "none", None),
        6: ("GPL-3.0", "header", 6), 7: ("Apache-2.0", "inherited", 3), 8: (None, "none", None), 9: ("Proprietary", "header", 9),
    }
    assert licenses.scan(empty).count() == 0 and licenses.scan(docs).count() == docs.count()


def test_cosines_against_plain_python():
    rng = random.Random(10)
    m = licenses.Matcher(licenses.TEMPLATES, np.arange(len(licenses.Matcher(licenses.TEMPLATES).vocab)) % 7, 40)
    terms = {int(h): i for i, h in enumerate(m.vocab)}
    texts = [" ".join(rng.choice(VOCAB + ["license", "the", "mit", "under", "rights", "version", "apache"]) for _ in range(rng.randint(0, 12))) for _ in range(40)]
    tok = textkern.Tokens(pa.array(texts))
    top, which = m.best(tok.hash, tok.doc, len(texts))
    tpl = textkern.Tokens(pa.array([t for _, t in licenses.TEMPLATES]))

    def vec(h):
        v = {}
        for x in h.tolist():
            v[x] = v.get(x, 0.0) + (m.idf[terms[x]] if x in terms else m.other)
        return v

    ts = [vec(tpl.hash[a:b]) for a, b in zip(tpl.first, tpl.first[1:])]
    for i, (a, b) in enumerate(zip(tok.first, tok.first[1:])):
        v = vec(tok.hash[a:b])
        cos = [sum(v.get(k, 0) * x for k, x in t.items()) / ((sum(x * x for x in v.values()) or 1) ** 0.5 * sum(x * x for x in t.values()) ** 0.5) for t in ts]
        assert abs(max(cos) - top[i]) < 1e-9


# -- 9 coding ---------------------------------------------------------------------------------------------------------------------------


def test_lengths_are_optimal_and_limited():
    rng = np.random.default_rng(3)
    for n, most in ((2, 4), (9, 4), (40, 8), (300, 20)):
        counts = np.zeros(1000, np.int64)
        counts[rng.choice(1000, n, replace=False)] = (rng.pareto(0.6, n) * 10).astype(np.int64) % 10**9 + 1
        lengths = huffman.code_lengths(counts, most)
        assert lengths.max() <= most and abs(sum(2.0 ** -int(x) for x in lengths if x) - 1) < 1e-12
        import heapq

        heap = [(int(c), i, [i]) for i, c in enumerate(counts) if c]
        depth = dict.fromkeys((i for _, i, _ in heap), 0)
        heapq.heapify(heap)
        while len(heap) > 1:
            a, b = heapq.heappop(heap), heapq.heappop(heap)
            for i in a[2] + b[2]:
                depth[i] += 1
            heapq.heappush(heap, (a[0] + b[0], a[1], a[2] + b[2]))
        free = sum(int(counts[i]) * d for i, d in depth.items())
        mine = int((counts * lengths).sum())
        assert mine == free if max(depth.values()) <= most else mine >= free


def test_round_trip(docs, corpus, empty):
    enc = huffman.encode(docs, block=16)
    got = [(r.doc_id, list(r.ids)) for r in huffman.decode(enc, block=16).collect()]
    with open(huffman.VOCABULARY, "rb") as f:
        e = huffman.encoder(f.read())
    want = [(i, e.encode_ordinary(t) if t else []) for i, t, *_ in corpus]
    key = lambda x: (x[0] is None, x[0] or 0, x[1])
    assert sorted(got, key=key) == sorted(want, key=key)
    r = enc.where("doc_id = 3").first()
    assert len(r.block_offsets) == -(-r.n_tokens // 16) and len(r.payload) == -(-r.n_bits // 8)
    assert [x.kind for x in huffman.encode(empty).collect()] == ["codebook"]


# -- pipeline ---------------------------------------------------------------------------------------------------------------------------


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    before = docs
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf)
        if name != "token_output":
            assert out.columns == before.columns and [f.dataType for f in out.schema] == [f.dataType for f in before.schema], name
        out.write.parquet(f"{tmp_path}/{name}")
        kept = spark.read.parquet(f"{tmp_path}/{name}")
        if name == "toxicity":
            bad = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").where("toxic = 1").collect()}
            assert len({r.doc_id for r in kept.collect()} & bad) <= 0.1 * len(bad)
        if name == "near_duplicates":
            assert kept.select("text").distinct().count() == kept.count()
        if name == "decontamination":
            assert decontaminate.matches(kept, spark.read.parquet(f"{sf}/benchmark.parquet")).count() == 0
        if name == "mixing":
            assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in docs.collect()}
        if name == "token_output":
            assert kept.where("kind = 'document'").count() == docs.count()
        docs = kept
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, before.limit(0), sf).collect()
