"""Objects on their parts, against SQL on odd urls."""

from __future__ import annotations

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import __spark_entry__ as entry
from linkloom import catalog

URLS = {
    "repeated": ["http://a.de/1", "http://a.de/1", "http://a.de/1", "http://www.a.de/1", "http://b.de/"],
    "null": [None, None, "http://a.de/1", "", "", "nonsense"],
    "only null": [None, None],
    "letters": ["http://WWW.a.DE:80/", "HTTP://a.de", "http://İx.de/", "http://xΣ/", "http://Σx.gr/", "http://ẞ.de#y", "http://m.blog.a.de?z", "http://a\nb.de/"],
    "none": [],
}


@pytest.mark.parametrize("kind", URLS)
def test_placement_of_odd_urls_as_in_sql(spark, tmp_path, kind):
    urls = URLS[kind]
    pq.write_table(pa.table({"page_id": pa.array(range(len(urls)), pa.int64()), "url": pa.array(urls, pa.string()), "html": pa.array(["<p>"] * len(urls), pa.string())}), f"{tmp_path}/pages.parquet")
    con = duckdb.connect()
    con.execute(f"create view pages as select * from '{tmp_path}/pages.parquet'")
    got = entry.queries()["placement_by_kind"](spark, str(tmp_path)).select("kind", "part", "n").collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, con.execute(catalog.SQL["placement_by_kind"]).fetchall()))
