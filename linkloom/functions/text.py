"""Words, sentences, urls and html as column expressions.

Each is built of JVM functions, and each has a DuckDB twin in ``oracle.py`` of this folder; both use the same
regular expressions without look-around, so results can be compared byte by byte.
"""

from __future__ import annotations

from unicodedata import normalize

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Words are runs of letters and digits of any script.
NOT_WORD = "[^\\pL\\pN]+"
ANCHOR = '<a\\s(?:[^>]*\\s)?href="([^"]*)"[^>]*>([^<]*)</a>'
#: Decoded one after another; that of the ampersand comes last, so nothing is decoded twice.
ENTITIES = (
    ("&middot;", "·"), ("&copy;", "©"), ("&reg;", "®"), ("&quot;", '"'), ("&lt;", "<"), ("&gt;", ">"), ("&nbsp;", " "), ("&#39;", "'"), ("&#039;", "'"), ("&apos;", "'"), ("&hellip;", "…"), ("&mdash;", "—"), ("&ndash;", "–"),
    ("&lsquo;", "‘"), ("&rsquo;", "’"), ("&ldquo;", "“"), ("&rdquo;", "”"), ("&laquo;", "«"), ("&raquo;", "»"), ("&bull;", "•"), ("&euro;", "€"), ("&pound;", "£"), ("&deg;", "°"), ("&szlig;", "ß"),
    *((f"&{x}{n};", y) for n, m in (("acute", "\u0301"), ("grave", "\u0300"), ("circ", "\u0302"), ("uml", "\u0308")) for x in "aeiouAEIOU" for y in [normalize("NFC", x + m)]),
    ("&ntilde;", "ñ"), ("&Ntilde;", "Ñ"), ("&ccedil;", "ç"), ("&Ccedil;", "Ç"), ("&amp;", "&"),
)


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), NOT_WORD), lambda x: x != "")


def tokens(df: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, pos, term), positions from 1."""
    return df.select(F.col(id_col).alias("id"), F.posexplode(words(F.col(text))).alias("p", "term")).select("id", (F.col("p") + 1).alias("pos"), "term")


def sentence_tokens(df: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, sent, pos, term): sentences end at .?! and line ends; pos counts inside the sentence."""
    s = df.select(F.col(id_col).alias("id"), F.posexplode(F.split(F.col(text), "[.?!\\n]+")).alias("sent", "s"))
    return s.select("id", "sent", F.posexplode(words(F.col("s"))).alias("p", "term")).select("id", "sent", (F.col("p") + 1).alias("pos"), "term")


def hash32(x: Column) -> Column:
    """First 32 bits of the md5, as a whole number: the portable name hash that places objects."""
    return F.conv(F.substring(F.md5(x), 1, 8), 16, 10).cast("long")


def host(url: Column) -> Column:
    """Letter by letter in lower case, as in SQL: a last sigma is a sigma, a dotted capital i one letter."""
    return F.lower(F.translate(F.regexp_extract(url, "^https?://([^/?#:]+)", 1), "İΣ", "iσ"))


def canonical_host(h: Column) -> Column:
    return F.regexp_replace(h, "^(www|m|blog)\\.", "")


def canonical_url(url: Column, drop_query: bool = True, strip_prefix: bool = True) -> Column:
    """Lower-case host without default port and www./m., no fragment, no query, no .html, no trailing slash."""
    u = F.regexp_replace(url, "#.*$", "")
    if drop_query:
        u = F.regexp_replace(u, "\\?.*$", "")
    h = F.lower(F.regexp_extract(u, "^https?://([^/?#:]+)", 1))
    if strip_prefix:
        h = F.regexp_replace(h, "^(www|m)\\.", "")
    path = F.regexp_replace(F.regexp_replace(F.regexp_extract(u, "^https?://[^/?#]+(/.*)?$", 1), "\\.html$", ""), "/+$", "")
    return F.concat(F.lit("http://"), h, path)


def visible(html: Column) -> Column:
    """Text of a page: no scripts, styles, comments, tags; entities decoded; blanks folded."""
    x = F.regexp_replace(html, "(?s)<script.*?</script>", " ")
    x = F.regexp_replace(F.regexp_replace(x, "(?s)<style.*?</style>", " "), "(?s)<!--.*?-->", " ")
    x = F.regexp_replace(x, "<[^>]*>", " ")
    for a, b in ENTITIES:
        x = F.replace(x, F.lit(a), F.lit(b))
    return F.trim(F.regexp_replace(x, "[ \\n\\t\\r]+", " "))


def main_text(html: Column) -> Column:
    """Visible text without navigation, advertisements and footers."""
    x = F.regexp_replace(html, "(?s)<nav>.*?</nav>", " ")
    x = F.regexp_replace(F.regexp_replace(x, '(?s)<div class="ad">.*?</div>', " "), "(?s)<footer>.*?</footer>", " ")
    return visible(x)


def links(pages: DataFrame) -> DataFrame:
    """(src, ord, href, anchor) of every link."""
    pat = F.lit(ANCHOR)
    both = F.arrays_zip(F.regexp_extract_all("html", pat, F.lit(1)).alias("href"), F.regexp_extract_all("html", pat, F.lit(2)).alias("anchor"))
    return pages.select(F.col("page_id").alias("src"), "url", F.posexplode(both).alias("ord", "l")).select("src", "url", "ord", "l.href", "l.anchor")


def resolved(url: Column, href: Column) -> Column:
    """Absolute form of absolute, host-less, rooted and relative references."""
    base = F.regexp_extract(url, "^(https?://[^/?#]+)", 1)
    folder = F.regexp_extract(url, "^(https?://[^/?#]+(?:/[^?#]*/|/)?)", 1)
    scheme = F.regexp_extract(url, "^(https?:)", 1)
    return (
        F.when(href.rlike("^https?://"), href)
        .when(href.startswith("//"), F.concat(scheme, href))
        .when(href.startswith("/"), F.concat(base, href))
        .otherwise(F.concat(folder, href))
    )
