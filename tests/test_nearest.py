"""Nearest vectors: against SQL on odd rows, and blocks of any size against all pairs."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import __spark_entry__ as entry
from linkloom import catalog
from linkloom.functions import nearest as N
from linkloom.operators import similar as S
from tests.oracle_compare import compare, connect

SF = "/root/testdata/sf0.001"


def stored_vectors(path, rows) -> str:
    ids, vectors = zip(*rows)
    pq.write_table(pa.table({"vec_id": pa.array(ids, pa.int64()), "embedding": pa.array(vectors, pa.list_(pa.float32())), "label": pa.array([0] * len(ids), pa.int32())}), f"{path}/embeddings.parquet")
    return str(path)


def held(spark, duck, d):
    sql = catalog.SQL["embedding_knn"].replace(" embeddings)", f" '{d}/embeddings.parquet')")
    got = entry.queries()["embedding_knn"](spark, d).select("src", "dst", "sim", "r").orderBy("src", "r", "dst").collect()
    cell = lambda x: "null" if x is None else float(x).hex() if isinstance(x, float) else x
    want = duck.execute(f"select * from ({sql}) order by src, r, dst").fetchall()
    assert [tuple(map(cell, x)) for x in got] == [tuple(map(cell, x)) for x in want] and want


@pytest.fixture(scope="module")
def duck():
    return connect(SF)


def test_vectors_of_length_zero_null_and_copies_as_in_sql(spark, duck, tmp_path):
    rng = np.random.default_rng(1)
    some = rng.normal(size=(30, 5)).astype(np.float32).tolist()
    rows = [*enumerate(some), (40, some[3]), (41, some[3]), (-7, some[3]), (50, [0.0] * 5), (51, [0.0] * 5), (60, None), (None, some[0]), (1 << 40, [-x for x in some[3]]), (70, [float("nan")] * 5)]
    held(spark, duck, stored_vectors(tmp_path, rows))


@pytest.mark.parametrize("rows", [[(1, [1.0, 2.0]), (2, None), (3, [2.0, 1.0]), (9, None), (4, [0.0, 0.0])], [(5, [1.0]), (6, [-1.0])], [(1, []), (2, [])], [(1, [1.0]), (1, [0.5]), (1, [2.0]), (2, [-1.0]), (2, None), (3, [4.0])]])
def test_fewer_partners_than_wanted_and_shared_ids_as_in_sql(spark, duck, tmp_path, rows):
    held(spark, duck, stored_vectors(tmp_path, rows))


def test_unlike_lengths_and_null_places_have_no_similarity(spark, tmp_path):
    d = stored_vectors(tmp_path, [(1, [1.0, 0.0]), (2, [1.0]), (3, [1.0, None]), (4, [1.0, 1.0])])
    got = {(x.src, x.dst): (x.sim, x.r) for x in entry.queries()["embedding_knn"](spark, d).collect()}
    assert len(got) == 12 and got[1, 4] == got[4, 1][:1] + (1,) and got[1, 2] == (None, 2) and got[1, 3] == (None, 3) and all(got[s, t][0] is None for s in (2, 3) for t in (1, 2, 3, 4) if s != t)


def test_empty_table(spark, tmp_path):
    pq.write_table(pa.table({"vec_id": pa.array([], pa.int64()), "embedding": pa.array([], pa.list_(pa.float32()))}), f"{tmp_path}/embeddings.parquet")
    assert entry.queries()["embedding_knn"](spark, str(tmp_path)).collect() == []


def test_no_join_of_single_pairs_and_parts_of_any_number(spark, duck, monkeypatch):
    monkeypatch.setattr(S, "QUERY_BYTES", 64 * 8 * 70)
    got = entry.queries()["embedding_knn"](spark, SF)
    plan = got._jdf.queryExecution().toString()
    assert "Join" not in plan and "Cartesian" not in plan
    assert compare(got.toPandas(), duck.execute(catalog.SQL["embedding_knn"]).df()) == ""


@pytest.mark.parametrize("kind", ["random", "rising", "copies", "rounded", "odd"])
def test_blocks_against_all_pairs(monkeypatch, kind):
    for name, x in (("QUERIES", 7), ("PARTNERS", 40), ("FIRST", 3), ("PAIRS", 50)):
        monkeypatch.setattr(N, name, x)
    rng, n, k = np.random.default_rng(3), 300, 5
    m = rng.normal(size=(n, 6))
    ids = np.sort(rng.integers(0, 250, n))
    if kind == "rising":  # later partners are better, so every block has hits
        m = np.stack([np.cos(a := np.arange(n) ** 2 / n**2), np.sin(a)], axis=1)
    elif kind == "copies":
        m = m[rng.integers(0, 9, n)]
    elif kind == "rounded":
        m = np.stack([np.ones(n), rng.integers(0, 40, n) * 1e-4], axis=1)
    elif kind == "odd":
        m[rng.integers(0, n, 20)], m[rng.integers(0, n, 20)] = 0.0, np.inf
        m[rng.integers(0, n, 40)] *= 1e-150
        m[rng.integers(0, n, 40)] *= 1e150
    with np.errstate(all="ignore"):
        length, want = np.sqrt(N.added(m * m)), []
        for a in range(n):
            sim = N.rounded(N.added(m[a][None] * m) / (length[a] * length))
            want += [(ids[a], *x) for x in sorted(((not np.isnan(s), -s if s == s else 0.0, t) for s, t in zip(sim, ids) if t != ids[a]))[:k]]
    vectors = pa.array(m.tolist(), pa.list_(pa.float64()))
    row = lambda flag: pa.record_batch([pa.array([0] * n, pa.int32()), pa.array([flag] * n), pa.array(ids), vectors], ["part", "partner", "id", "e"])
    both = pa.Table.from_batches([row(False), row(True)]).to_batches(max_chunksize=90)
    got = [x for b in N.best(iter(both), k) for x in zip(*(b.column(c).to_pylist() for c in ("src", "dst", "sim")))]
    assert sorted((s, x == x, -x if x == x else 0.0, t) for s, t, x in got) == sorted(want)
