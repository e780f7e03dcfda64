"""DuckDB texts shared by the oracles: the twins of ``text.py`` and the stand-in graphs."""

from __future__ import annotations

from linkloom.functions.text import ENTITIES

WORDS = "list_filter(string_split_regex(lower({0}), '[^\\pL\\pN]+'), lambda x: x <> '')"


def tok(table: str = "documents", id_col: str = "doc_id", text: str = "text", name: str = "tok") -> str:
    """A CTE (id, pos, term)."""
    return f"{name} as (select id, unnest(range(1, len(w) + 1)) pos, unnest(w) term from (select {id_col} id, {WORDS.format(text)} w from {table}))"


TOK = tok()
STOK = f"""stok as (select id, sent, unnest(range(1, len(w) + 1)) pos, unnest(w) term from
 (select id, sent, {WORDS.format('s')} w from (select doc_id id, unnest(range(0, len(ss))) sent, unnest(ss) s from (select doc_id, string_split_regex(text, '[.?!\\n]+') ss from documents))))"""
HOST = "lower(regexp_extract(url, '^https?://([^/?#:]+)', 1))"
CHOST = f"regexp_replace({HOST}, '^(www|m|blog)\\.', '')"
LINKS = """links as (select page_id src, url, unnest(range(0, len(h))) ord, unnest(h) href, unnest(a) anchor from
 (select page_id, url, regexp_extract_all(html, '<a\\s(?:[^>]*\\s)?href="([^"]*)"[^>]*>([^<]*)</a>', 1) h, regexp_extract_all(html, '<a\\s(?:[^>]*\\s)?href="([^"]*)"[^>]*>([^<]*)</a>', 2) a from pages))"""


def h32(x: str) -> str:
    return f"('0x' || substr(md5({x}), 1, 8))::bigint"


def canon(url: str = "url") -> str:
    u = f"regexp_replace(regexp_replace({url}, '#.*$', ''), '\\?.*$', '')"
    h = f"regexp_replace(lower(regexp_extract({u}, '^https?://([^/?#:]+)', 1)), '^(www|m)\\.', '')"
    return f"'http://' || {h} || regexp_replace(regexp_replace(regexp_extract({u}, '^https?://[^/?#]+(/.*)?$', 1), '\\.html$', ''), '/+$', '')"


def visible(x: str = "html") -> str:
    x = f"regexp_replace({x}, '(?s)<script.*?</script>', ' ', 'g')"
    x = f"regexp_replace(regexp_replace({x}, '(?s)<style.*?</style>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g')"
    x = f"regexp_replace({x}, '<[^>]*>', ' ', 'g')"
    for a, b in ENTITIES:
        x = f"replace({x}, '{a}', '{b.replace(chr(39), chr(39) * 2)}')"
    return f"trim(regexp_replace({x}, '[ \\n\\t\\r]+', ' ', 'g'), ' ')"


#: Graphs: nodes (id, site) as n_<graph>, distinct edges without self-links (src, dst) as e_<graph>.
SLUG = f"""{LINKS}, cnt as (select count(*) n from pages),
n_slug as (select page_id id, {HOST} site from pages),
e_slug as (select distinct src, t dst from (select src, {h32("href || '|' || (src % 31)")} % n t from links, cnt) where src <> t)"""
HUB = f"""{LINKS}, cnt as (select count(*) n from pages),
n_hub as (select page_id id, {HOST} site from pages),
e_hub as (select distinct src, t dst from (select src, {h32("href")} % n t from links, cnt) where src <> t)"""
PART = """n_part as (select p_partkey id, p_brand site from part),
e_part as (select distinct a.l_partkey src, b.l_partkey dst from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and b.l_linenumber = a.l_linenumber + 1 where a.l_partkey <> b.l_partkey)"""
DOC = f"""dcnt as (select count(*) n from documents),
n_doc as (select doc_id id, source site from documents),
lead0 as (select doc_id, list_filter(list_transform(string_split_regex(text, '[.?!\\n]+'), lambda s: {WORDS.format('s')}[1]), lambda x: x is not null) f from documents),
e_doc as (select distinct doc_id src, t dst from (select doc_id, {h32("w || '|' || (doc_id % 31)")} % n t from
 (select doc_id, unnest(list_distinct(f[1:6])) w from lead0), dcnt) where doc_id <> t)"""
TRADE = """e_trade as (select distinct o_custkey src, l_suppkey dst from orders join lineitem on l_orderkey = o_orderkey)"""
GRAPHS = {"slug": SLUG, "hub": HUB, "part": PART, "doc": DOC}

ROUNDS = 8


def vote(g: str, rounds: int = ROUNDS, power: str = "1000000000 // count(*) over (partition by site)", intra: int = 4, alpha: int = 85, init: str | None = None, credit_intra: bool = True) -> str:
    """CTEs up to s_<g>(id, score): unrolled rounds in whole numbers.  intra: divisor of same-site increments, 0 to drop them."""
    inner = f"inc * {alpha} // (100 * deg)"
    send = inner if intra == 1 else f"case when a.site = b.site then {'0' if intra == 0 else f'({inner}) // {intra}'} else {inner} end"
    out = [GRAPHS[g], f"deg_{g} as (select src, count(*) deg from e_{g} group by src)", init or f"i0_{g} as (select id, {power} inc from n_{g})"]
    for k in range(1, rounds + 1):
        out.append(
            f"i{k}_{g} as (select dst id, sum({send})::bigint inc from i{k - 1}_{g} i join e_{g} e on e.src = i.id join deg_{g} d on d.src = e.src join n_{g} a on a.id = e.src join n_{g} b on b.id = e.dst group by dst)"
        )
    union = " union all ".join(f"select id, inc from i{k}_{g}" for k in range(rounds + 1))
    out.append(f"s_{g} as (select id, sum(inc)::bigint score from ({union}) group by id)")
    return ",\n".join(out)
