"""Operator 7: mixing sources to target weights through a tree domain - language - source.

A node's budget is split among its children by weight.  A child that can't use its share (its tokens times
``max_epochs``) takes what it can, and the rest goes to its siblings by weight; only what no sibling can use goes back
to the parent's siblings, and so on up.  The tree has one leaf for each source and language: it is solved on the driver
from one aggregated row a leaf, in whole tokens.

A leaf with budget b and supply s takes b // s whole epochs and of one more epoch the longest prefix of at most b mod s tokens
in a seeded order, that of (hash of the id, id).  The prefix's end is found in two steps, first over ``2**PREFIX_BITS`` ranges of the hash, then
among the documents of the one range in which the budget ends, so no task sorts a whole leaf.  Texts are read once to count tokens, into a narrow
table; with each leaf's end known, a document's copies follow from its own row.

Defined results: a null domain, language or source is a branch of its own, named '(none)'; null and empty texts have 0 tokens and are taken in every
epoch, of a leaf without tokens once, and in a prefix that reaches them; the tokens of a text of any length are all counted.  Ties: rows that share an id, or have none, stand at one place of
the order and go into a prefix together or not at all.  An empty table gives an empty result.  Further columns, whatever their names, are kept as they are by
``mixed``.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.llm.common import cut, table

LEVELS = ("domain", "lang", "source")
PREFIX_BITS = 12
MAX_EPOCHS = 4
#: Leaves are broadcast up to this number; beyond it documents are shuffled by leaf.
BROADCAST_LEAVES = 200_000
LANG_WEIGHTS = {"en": 0.4, "de": 0.2, "fr": 0.2, "es": 0.2}


def domain_of(source: Column) -> Column:
    """Sources in five domains, by the number in their name; the documents carry no domain of their own."""
    return F.concat(F.lit("domain"), F.coalesce(F.regexp_extract(source, "([0-9]+)", 1).try_cast("long") % 5, F.lit(0)).cast("string"))


def n_tokens(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit("[^ \\t\\n\\r\\f]+")), F.lit(0)).cast("long")


def fill(total: int, parts: list[tuple[float, int]]) -> list[int]:
    """Whole tokens for children of (weight, capacity): by weight, none above its capacity, the rest to those with room.

    Children of weight 0 get nothing.  Rounding goes to the largest remainders, first child first.
    """
    got = [0] * len(parts)
    left, live = min(total, sum(c for w, c in parts if w > 0)), [i for i, (w, c) in enumerate(parts) if w > 0 and c > 0]
    while left > 0 and live:
        weight = sum(parts[i][0] for i in live)
        exact = [left * parts[i][0] / weight for i in live]
        full = [i for i, x in zip(live, exact) if got[i] + x >= parts[i][1]]
        if full:
            for i in full:
                left -= parts[i][1] - got[i]
                got[i] = parts[i][1]
            live = [i for i in live if i not in full]
            continue
        add = [int(x) for x in exact]
        for k in sorted(range(len(live)), key=lambda k: (add[k] - exact[k], k))[: left - sum(add)]:
            add[k] += 1
        for i, x in zip(live, add):
            got[i] += x
        break
    return got


def budgets(supply: Mapping[tuple, int], total: int, weights: Mapping[tuple, float], max_epochs: int = MAX_EPOCHS) -> dict[tuple, int]:
    """Tokens for each leaf path.  ``weights``: by path from the root, of any length; a path that isn't there weighs 1.

    One pass up adds rooms, one down splits budgets: linear in leaves, but for the sort of each node's children.
    """
    room: dict[tuple, int] = {(): 0}
    children: dict[tuple, set] = {}
    for p, n in supply.items():
        for k in range(len(p) + 1):
            room[p[:k]] = room.get(p[:k], 0) + n * max_epochs
            if k:
                children.setdefault(p[: k - 1], set()).add(p[:k])
    out: dict[tuple, int] = {}
    todo = [((), total)] if supply else []
    while todo:
        path, budget = todo.pop()
        below = sorted(children.get(path, ()))
        if below:
            todo += zip(below, fill(budget, [(weights.get(c, 1.0), room[c]) for c in below]))
        else:
            out[path] = budget
    return out


def first_epochs(supply: Mapping[tuple, int], total: int, weights: Mapping[tuple, float], max_epochs: int = MAX_EPOCHS) -> dict[tuple, int]:
    """Budgets of the first total, from the given one on, at which each leaf has its supply: whole tokens may leave one short of its exact share.

    The step doubles, so a total that the caps keep from reaching a leaf ends at the most that all leaves can use.
    """
    most, step = max_epochs * sum(supply.values()), 1
    while True:
        got = budgets(supply, total, weights, max_epochs)
        if total >= most or all(got[p] >= n for p, n in supply.items()):
            return got
        total, step = min(most, total + step), 2 * step


def prepared(docs: DataFrame, text_col: str = "text", lang: Column | None = None, source: Column | None = None, domain: Column | None = None) -> list[Column]:
    """Tree columns and token count, under names that start with '_mix_'."""
    source = F.col("source") if source is None else source
    lang = F.col("lang") if lang is None else lang
    domain = F.when(source.isNotNull(), domain_of(source)) if domain is None else domain
    none = F.lit("(none)")
    return [F.coalesce(c.cast("string"), none).alias(f"_mix_{n}") for n, c in zip(LEVELS, (domain, lang, source))] + [n_tokens(F.col(text_col)).alias("_mix_tokens")]


KEYS = [f"_mix_{n}" for n in LEVELS]


def slim(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = 7) -> DataFrame:
    """(keys, _mix_tokens, _mix_id, _mix_hash) of every document, cut: the only reading of the texts."""
    i = F.col(f"`{id_col}`")
    return cut(docs.select(*prepared(docs, text_col), i.alias("_mix_id"), F.xxhash64(F.lit(seed), i).alias("_mix_hash")))


def leaves_of(
    narrow: DataFrame,
    weights: Mapping[tuple, float] | None = None,
    total: int | None = None,
    max_epochs: int = MAX_EPOCHS,
    temper: float | None = None,
) -> DataFrame:
    """One row for each leaf: its budget, supply, whole epochs, rest, and the place (hash, id) at which its prefix ends.

    total: tokens in all; None: as many as there are.  temper: instead of given weights, a leaf weighs its tokens to that power, and
    total None means the least total at which every leaf gets its first epoch, so nothing is dropped.
    """
    spark = narrow.sparkSession
    r = F.shiftrightunsigned("_mix_hash", 64 - PREFIX_BITS)
    ranges = cut(narrow.groupBy(*KEYS, r.alias("r")).agg(F.sum("_mix_tokens").alias("t")))
    supply = {tuple(x[:3]): x[3] for x in ranges.groupBy(*KEYS).agg(F.sum("t")).collect()}  # one row a leaf of the tree
    least = total is None
    if temper is not None:
        share = {p: float(n) ** temper for p, n in supply.items()}
        weights = {}
        for depth in range(1, len(LEVELS) + 1):
            for p, x in share.items():
                weights[p[:depth]] = weights.get(p[:depth], 0.0) + x
        if total is None:
            whole = sum(share.values()) or 1.0
            total = max([-int(-n * whole // share[p]) for p, n in supply.items() if n], default=0)
    if temper is not None and least:
        got = first_epochs(supply, total, weights, max_epochs)
    else:
        got = budgets(supply, sum(supply.values()) if total is None else total, weights or {}, max_epochs)
    rows = [(*p, b, supply[p], b // supply[p] if supply[p] else 1, b % supply[p] if supply[p] else 0) for p, b in got.items()]
    leaves = spark.createDataFrame(rows, ", ".join(f"{k} string" for k in KEYS) + ", budget long, supply long, epochs long, rest long")
    few = F.broadcast if len(rows) <= BROADCAST_LEAVES else (lambda df: df)
    edge = ranges.withColumn("upto", F.sum("t").over(Window.partitionBy(*KEYS).orderBy("r"))).join(few(leaves.select(*KEYS, "rest")), KEYS).where("upto > rest")
    edge = edge.groupBy(*KEYS).agg(F.min_by(F.struct("r", (F.col("upto") - F.col("t")).alias("before")), "r").alias("e")).select(*KEYS, "e.r", "e.before")
    ends = narrow.withColumn("r", r).join(few(edge), [*KEYS, "r"]).groupBy(*KEYS, "before", "_mix_hash", "_mix_id").agg(F.sum("_mix_tokens").alias("t"))
    ends = ends.withColumn("upto", F.col("before") + F.sum("t").over(Window.partitionBy(*KEYS).orderBy("_mix_hash", "_mix_id"))).join(few(leaves.select(*KEYS, "rest")), KEYS)
    ends = ends.groupBy(*KEYS).agg(F.max(F.when(F.col("upto") <= F.col("rest"), F.struct("_mix_hash", "_mix_id"))).alias("last"), F.min(F.struct("_mix_hash", "_mix_id")).alias("first"))
    out = leaves.join(ends, KEYS, "left").select(*KEYS, "budget", "supply", "epochs", "rest", F.col("first").isNull().alias("whole"), F.col("last").alias("last"), F.shiftrightunsigned("first._mix_hash", 64 - PREFIX_BITS).alias("edge"))
    return few(cut(out))


def with_copies(rows: DataFrame, leaves: DataFrame) -> DataFrame:
    """rows (keys, _mix_id, _mix_hash, ...) with '_mix_copies', how many times each is taken."""
    at, r = F.struct("_mix_hash", "_mix_id"), F.shiftrightunsigned("_mix_hash", 64 - PREFIX_BITS)
    more = F.when((F.col("rest") == 0) | F.col("whole"), F.col("rest") > 0).when(r != F.col("edge"), r < F.col("edge")).otherwise(F.coalesce(at <= F.col("last"), F.lit(False)))
    return rows.join(leaves, KEYS).withColumn("_mix_copies", F.col("epochs") + more.cast("long")).drop("budget", "supply", "epochs", "rest", "whole", "last", "edge")


def plan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = 7, **how) -> tuple[DataFrame, DataFrame]:
    """The narrow table of the documents, and its leaves with the columns' names behind '_leaf_'."""
    own = slim(docs, id_col, text_col, seed)
    leaves = leaves_of(own, **how)
    return own, leaves.select(*KEYS, *[F.col(c).alias(f"_leaf_{c}") for c in ("budget", "supply", "epochs", "rest", "last")])


def copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = 7, **how) -> DataFrame:
    """(doc_id, domain, lang, source, tokens, copies, under names that start with '_mix_' but for doc_id) of every document; the texts are read once."""
    own = slim(docs, id_col, text_col, seed)
    return with_copies(own, leaves_of(own, **how)).select(F.col("_mix_id").alias("doc_id"), *KEYS, "_mix_tokens", "_mix_copies")


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", seed: int = 7, **how) -> DataFrame:
    """The rows of docs, each as often as it is taken: texts are read once to count and once to be written."""
    leaves = leaves_of(slim(docs, id_col, text_col, seed), **how)
    i = F.col(f"`{id_col}`")
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_mix_row")
    keyed = docs.select(row, *prepared(docs, text_col)[:-1], i.alias("_mix_id"), F.xxhash64(F.lit(seed), i).alias("_mix_hash"))
    taken = with_copies(keyed, leaves).where("_mix_copies > 0")
    taken = taken.select("_mix_row", F.explode(F.sequence(F.lit(1), F.col("_mix_copies").cast("int"))).alias("_mix_copy"))
    return taken.select(*[F.col("_mix_row").getField(c).alias(c) for c in docs.columns])


def production_weights() -> dict[tuple, float]:
    """Domains alike, English twice another language, sources alike."""
    return {(f"domain{d}", lang): w for d in range(5) for lang, w in LANG_WEIGHTS.items()}


def op7_mixing_budgets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, domain, lang, source, tokens, copies) of every document, copies 0 where it isn't taken."""
    rows = copies(table(spark, sf_dir, "documents"), weights=production_weights())
    return rows.select("doc_id", *[F.col(f"_mix_{n}").alias(n) for n in LEVELS], F.col("_mix_tokens").alias("tokens"), F.col("_mix_copies").alias("copies"))
