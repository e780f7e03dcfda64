"""Function surface: strings, dates, numbers, arrays, maps, JSON, XML, conditionals and user functions over the given tables."""

from __future__ import annotations

import bz2
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.sources.tables import table


def _select(name: str, source: str, exprs: dict[str, tuple[str, str]], where: str | None = None) -> None:
    """One query: for each output column, the Spark expression and its DuckDB twin."""
    w = f" where {where}" if where else ""
    sql = "select " + ", ".join(f"{b} as {c}" for c, (_, b) in exprs.items()) + f" from {source}{w}"

    def run(spark: SparkSession, sf: str) -> DataFrame:
        df = table(spark, sf, source)
        return (df.where(where) if where else df).selectExpr(*[f"{a} as {c}" for c, (a, _) in exprs.items()])

    query(f"op_{name}", sql)(run)


same = lambda x: (x, x)
_select("str_url_parts", "pages", {"page_id": same("page_id"), "host": ("parse_url(url, 'HOST')", "regexp_extract(url, '^https?://([^/?#:]+)', 1)"), "path": ("parse_url(url, 'PATH')", "regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1)"), "q": ("coalesce(parse_url(url, 'QUERY'), '')", "regexp_extract(url, '\\?([^#]*)', 1)")})
_select("str_case_trim", "part", {"p_partkey": same("p_partkey"), "u": same("upper(p_name)"), "t": same("trim(concat('  ', p_name, ' '))"), "r": same("reverse(p_name)"), "l": same("left(p_name, 3)"), "i": ("instr(p_name, 'a')", "instr(p_name, 'a')")})
_select("str_regex", "pages", {"page_id": same("page_id"), "n": ("regexp_count(html, '<p>')", "len(regexp_extract_all(html, '<p>'))"), "x": ("regexp_replace(url, '[0-9]+', '#')", "regexp_replace(url, '[0-9]+', '#', 'g')"), "m": ("url rlike 'utm'", "regexp_matches(url, 'utm')")})
_select("str_split", "part", {"p_partkey": same("p_partkey"), "a": ("split_part(p_name, ' ', 1)", "split_part(p_name, ' ', 1)"), "n": ("size(split(p_name, ' '))", "len(string_split(p_name, ' '))"), "j": ("concat_ws('-', split(p_name, ' '))", "array_to_string(string_split(p_name, ' '), '-')")})
_select("str_pad_repeat", "supplier", {"s_suppkey": same("s_suppkey"), "l": ("lpad(cast(s_suppkey as string), 8, '0')", "lpad(s_suppkey::varchar, 8, '0')"), "r": ("rpad(s_name, 24, '.')", "rpad(s_name, 24, '.')"), "x": same("repeat('ab', 3)"), "t": ("translate(s_name, 'Sup', 'sUP')", "translate(s_name, 'Sup', 'sUP')")})
_select("str_hash", "documents", {"doc_id": same("doc_id"), "m": same("md5(text)"), "s": ("sha2(text, 256)", "sha256(text)"), "n": ("octet_length(text)", "strlen(text)"), "c": ("length(text)", "length(text)")})
_select("str_encode", "part", {"p_partkey": same("p_partkey"), "b": ("base64(cast(p_name as binary))", "to_base64(encode(p_name))"), "h": ("hex(p_name)", "hex(p_name)"), "u": ("url_encode(p_name)", "replace(url_encode(p_name), '%20', '+')"), "a": same("ascii(p_name)")})
_select("str_distance", "part", {"p_partkey": same("p_partkey"), "d": same("levenshtein(p_name, p_type)"), "s": ("startswith(p_name, 'a')", "starts_with(p_name, 'a')"), "e": ("endswith(p_name, 'e')", "ends_with(p_name, 'e')")})
_select("date_trunc_parts", "orders", {"o_orderkey": same("o_orderkey"), "m": ("date_format(date_trunc('month', o_orderdate), 'yyyy-MM-dd')", "strftime(date_trunc('month', o_orderdate), '%Y-%m-%d')"), "y": ("year(o_orderdate)", "year(o_orderdate)"), "q": ("quarter(o_orderdate)", "quarter(o_orderdate)"), "w": ("weekofyear(o_orderdate)", "weekofyear(o_orderdate)"), "d": ("dayofyear(o_orderdate)", "dayofyear(o_orderdate)")})
_select("date_arith", "orders", {"o_orderkey": same("o_orderkey"), "n": ("datediff(o_orderdate, date'1990-01-01')", "date_diff('day', date '1990-01-01', o_orderdate::date)"), "p": ("date_format(o_orderdate + interval 90 days, 'yyyy-MM-dd')", "strftime(o_orderdate + interval 90 day, '%Y-%m-%d')"), "l": ("date_format(last_day(o_orderdate), 'yyyy-MM-dd')", "strftime(last_day(o_orderdate::date), '%Y-%m-%d')")})
_select("date_format", "events", {"event_id": same("event_id"), "f": ("date_format(ts, 'yyyy/MM/dd HH:mm')", "strftime(ts, '%Y/%m/%d %H:%M')"), "s": ("unix_seconds(cast(ts as timestamp))", "epoch_us(ts) // 1000000"), "h": ("hour(ts)", "hour(ts)")})
_select("math_int", "lineitem", {"k": ("l_orderkey * 10 + l_linenumber", "l_orderkey * 10 + l_linenumber"), "d": ("l_partkey div 7", "l_partkey // 7"), "m": same("l_partkey % 7"), "g": same("greatest(l_partkey, l_suppkey)"), "s": ("sign(l_partkey - l_suppkey)", "sign(l_partkey - l_suppkey)")})
_select("math_float_rounded", "customer", {"c_custkey": same("c_custkey"), "l": ("round(ln(abs(c_acctbal) + 1), 6)", "round(ln(abs(c_acctbal) + 1), 6)"), "s": ("round(sqrt(abs(c_acctbal)), 6)", "round(sqrt(abs(c_acctbal)), 6)"), "p": ("round(pow(c_custkey, 0.5), 6)", "round(pow(c_custkey, 0.5), 6)"), "f": ("floor(c_acctbal)", "floor(c_acctbal)")})
_select("math_bits", "supplier", {"s_suppkey": same("s_suppkey"), "a": same("s_suppkey & 5"), "o": same("s_suppkey | 5"), "x": ("s_suppkey ^ 5", "xor(s_suppkey, 5)"), "c": ("bit_count(s_suppkey)", "bit_count(s_suppkey)"), "b": ("bin(s_suppkey)", "bin(s_suppkey)"), "l": ("shiftleft(s_suppkey, 3)", "s_suppkey << 3")})
_select("math_buckets", "orders", {"o_orderkey": same("o_orderkey"), "b": ("least(greatest(cast(floor(o_totalprice / 1000) as int), 0), 400)", "least(greatest(floor(o_totalprice / 1000)::int, 0), 400)"), "w": ("width_bucket(o_totalprice, 0, 1000000, 100)", "least(greatest(floor(o_totalprice / 10000)::bigint + 1, 0), 101)")})
_W = O.WORDS.format("text")
_SW = f"filter(split(lower(text), r'{T.NOT_WORD}'), x -> x != '')"
_select("arr_setops", "documents", {"doc_id": same("doc_id"), "d": (f"size(array_distinct({_SW}))", f"len(list_distinct({_W}))"), "i": (f"size(array_intersect({_SW}, array('the', 'of', 'que')))", f"len(list_intersect(list_distinct({_W}), ['the', 'of', 'que']))"), "c": (f"array_contains({_SW}, 'the')", f"list_contains({_W}, 'the')"), "o": (f"arrays_overlap({_SW}, array('der', 'que'))", f"list_has_any({_W}, ['der', 'que'])")})
_select("arr_hof", "documents", {"doc_id": same("doc_id"), "n": (f"aggregate({_SW}, 0L, (a, x) -> a + length(x))", f"coalesce(list_sum(list_transform({_W}, lambda x: length(x))), 0)::bigint"), "l": (f"size(filter({_SW}, x -> length(x) > 8))", f"len(list_filter({_W}, lambda x: length(x) > 8))"), "e": (f"exists({_SW}, x -> x = 'the')", f"list_contains({_W}, 'the')")})
_select("arr_slice", "documents", {"doc_id": same("doc_id"), "f": (f"array_join(slice({_SW}, 1, 3), ' ')", f"array_to_string(({_W})[1:3], ' ')"), "m": (f"array_max(transform({_SW}, x -> length(x)))", f"list_max(list_transform({_W}, lambda x: length(x)))"), "p": (f"array_position({_SW}, 'the')", f"coalesce(list_position({_W}, 'the'), 0)")})
_select("arr_zip", "part", {"p_partkey": same("p_partkey"), "z": ("array_join(zip_with(split(p_name, ' '), split(p_name, ' '), (a, b) -> concat(a, ':', b)), ',')", "array_to_string(list_transform(string_split(p_name, ' '), lambda a: a || ':' || a), ',')"), "s": ("array_join(array_sort(split(p_name, ' ')), ' ')", "array_to_string(list_sort(string_split(p_name, ' ')), ' ')")})
_select("arr_vector_cosine", "embeddings", {"vec_id": same("vec_id"), "l": ("round(sqrt(aggregate(transform(embedding, x -> cast(x as double) * x), 0D, (a, x) -> a + x)), 5)", "round(sqrt(list_dot_product(embedding::double[], embedding::double[])), 5)"), "n": ("size(embedding)", "len(embedding)")})
_select("map_hof", "events", {"event_id": same("event_id"), "k": ("array_join(map_keys(from_json(props, 'map<string,int>')), ',')", "array_to_string(json_keys(props), ',')"), "v": ("aggregate(map_values(transform_values(from_json(props, 'map<string,int>'), (k, v) -> v * 2)), 0, (a, x) -> a + x)", "(json_extract(props, '$.k')::int * 2)")})
_select("json_extract", "events", {"event_id": same("event_id"), "k": ("cast(get_json_object(props, '$.k') as int)", "json_extract(props, '$.k')::int"), "m": ("get_json_object(props, '$.none')", "json_extract_string(props, '$.none')")})
_select("json_from_to", "events", {"event_id": same("event_id"), "j": ("to_json(named_struct('k', from_json(props, 'k int').k, 't', event_type))", "json_object('k', json_extract(props, '$.k')::int, 't', event_type)::varchar")})
_select("cond_null", "orders", {"o_orderkey": same("o_orderkey"), "c": ("case when o_totalprice > 100000 then 'high' when o_totalprice > 50000 then 'mid' else 'low' end",) * 2, "n": same("nullif(o_orderstatus, 'F')"), "z": same("coalesce(nullif(o_orderstatus, 'F'), 'done')"), "t": ("try_cast(o_orderpriority as int)", "try_cast(o_orderpriority as int)")})


@query("op_arr_explode", f"with {O.TOK} select id, pos, term from tok where pos <= 5")
def arr_explode(s: SparkSession, d: str) -> DataFrame:
    return T.tokens(table(s, d, "documents")).where("pos <= 5")


@query("op_date_sequence", "select strftime(d, '%Y-%m-%d') d, count(event_id) n from (select unnest(range(date '2024-01-01', date '2024-02-01', interval 1 day)) d) left join events on ts::date = d group by d")
def date_sequence(s: SparkSession, d: str) -> DataFrame:
    """Every day of a month, with or without events."""
    days = s.range(1).select(F.explode(F.expr("sequence(date'2024-01-01', date'2024-01-31', interval 1 day)")).alias("day"))
    e = table(s, d, "events").groupBy(F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    return days.join(e, "day", "left").select(F.date_format("day", "yyyy-MM-dd").alias("d"), F.coalesce("n", F.lit(0)).alias("n"))


@query("op_map_build", f"with {O.TOK}, c as (select id, term, count(*) n from tok group by id, term) select id, string_agg(term || '=' || n, ' ' order by term) bag from c group by id")
def map_build(s: SparkSession, d: str) -> DataFrame:
    """Sparse vector of a document as a map from word to count, shown sorted."""
    c = T.tokens(table(s, d, "documents")).groupBy("id", "term").agg(F.count(F.lit(1)).alias("n"))
    m = c.groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("term", "n"))).alias("m"))
    return m.select("id", F.array_join(F.transform(F.array_sort(F.map_keys("m")), lambda k: F.concat(k, F.lit("="), F.col("m")[k].cast("string"))), " ").alias("bag"))


@query("op_variant")
def variant(s: SparkSession, d: str) -> DataFrame:
    v = table(s, d, "events").select("event_id", F.parse_json("props").alias("v"))
    return v.select("event_id", F.try_variant_get("v", "$.k", "int").alias("k"), F.schema_of_variant("v").alias("kind"))


@query("op_xml_xpath", "select r_regionkey, r_name as name from region")
def xml_xpath(s: SparkSession, d: str) -> DataFrame:
    x = table(s, d, "region").select("r_regionkey", F.concat(F.lit("<r><n>"), "r_name", F.lit("</n></r>")).alias("x"))
    return x.select("r_regionkey", F.xpath_string("x", F.lit("r/n")).alias("name"))


# -- user functions ----------------------------------------------------------------------------------------------------------------------


@query("op_udf_scalar", f"select page_id, {O.canon()} u from pages")
def udf_scalar(s: SparkSession, d: str) -> DataFrame:
    """Row-at-a-time Python, for comparison with url_normalise."""
    import re

    def canon(u: str) -> str:
        u = re.sub(r"\?.*$", "", re.sub("#.*$", "", u))
        host = re.sub(r"^(www|m)\.", "", re.match("https?://([^/?#:]+)", u)[1].lower())
        path = re.match("https?://[^/?#]+(/.*)?$", u)
        return "http://" + host + re.sub("/+$", "", re.sub(r"\.html$", "", (path and path[1]) or ""))

    return table(s, d, "pages").select("page_id", F.udf(canon, "string")("url").alias("u"))


@query("op_udf_arrow")
def udf_arrow(s: SparkSession, d: str) -> DataFrame:
    packed = F.udf(lambda x: len(bz2.compress(x.encode())), "int", useArrow=True)
    return table(s, d, "pages").select("page_id", packed("html").alias("packed"))


@query("op_udf_pandas_agg", "with m as (select label, quantile_cont(vec_id::double, 0.5) mid from embeddings group by label) select label, mid from m")
def udf_pandas_agg(s: SparkSession, d: str) -> DataFrame:
    @F.pandas_udf("double")
    def middle(x: pd.Series) -> float:
        return float(x.median())

    return table(s, d, "embeddings").groupBy("label").agg(middle("vec_id").alias("mid"))


@query("op_udf_grouped_map", "select source, doc_id from documents qualify row_number() over (partition by source order by n_chars desc, doc_id) = 1")
def udf_grouped_map(s: SparkSession, d: str) -> DataFrame:
    def top(f: pd.DataFrame) -> pd.DataFrame:
        return f.sort_values(["n_chars", "doc_id"], ascending=[False, True]).head(1)[["source", "doc_id"]]

    return table(s, d, "documents").select("source", "doc_id", "n_chars").groupBy("source").applyInPandas(top, "source string, doc_id long")


@query("op_udf_cogroup", "select lang, (select count(*) from documents x where x.lang = d.lang) n, count(l.doc_id) labelled from documents d left join labels l using (doc_id) group by lang")
def udf_cogroup(s: SparkSession, d: str) -> DataFrame:
    def both(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        lang = a["lang"].iloc[0] if len(a) else b["l"].iloc[0]
        return pd.DataFrame({"lang": [lang], "n": [len(a)], "labelled": [len(b)]})

    docs = table(s, d, "documents").select("doc_id", "lang")
    lab = table(s, d, "labels").select("doc_id").join(docs, "doc_id").select("doc_id", F.col("lang").alias("l"))
    return docs.groupBy("lang").cogroup(lab.groupBy("l")).applyInPandas(both, "lang string, n long, labelled long")


@query("op_udf_map_in_pandas", f"with {O.LINKS} select src page_id, count(*) links from links group by src")
def udf_map_in_pandas(s: SparkSession, d: str) -> DataFrame:
    def count(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"page_id": f["page_id"], "links": f["html"].str.count('<a href="')})

    return table(s, d, "pages").select("page_id", "html").mapInPandas(count, "page_id long, links long").where("links > 0")


@query("op_udtf", f"with {O.LINKS} select src page_id, href, anchor from links")
def udtf(s: SparkSession, d: str) -> DataFrame:
    import re

    @F.udtf(returnType="href: string, anchor: string")
    class HtmlLinks:
        def eval(self, html: str):
            yield from re.findall(T.ANCHOR, html or "")

    s.udtf.register("linkloom_links", HtmlLinks)
    table(s, d, "pages").createOrReplaceTempView("linkloom_pages")
    return s.sql("select page_id, href, anchor from linkloom_pages, lateral linkloom_links(html)")


@query("op_sql_udf", f"select page_id, {O.CHOST} site from pages")
def sql_udf(s: SparkSession, d: str) -> DataFrame:
    s.sql("create or replace temporary function linkloom_site(u string) returns string return regexp_replace(lower(parse_url(u, 'HOST')), '^(www|m|blog)[.]', '')")
    table(s, d, "pages").createOrReplaceTempView("linkloom_pages")
    return s.sql("select page_id, linkloom_site(url) site from linkloom_pages")
