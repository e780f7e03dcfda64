"""Site-aware link votes.

Every site starts with the same power, shared by its pages.  In each round a page passes on ``alpha`` of the increment it
received, split over its links; what stays inside a site is divided by ``intra``.  A page's score is all it ever received, its start
included.  With power by page and no discount this is the classic random-surfer score.

One row of a page carries both its last increment and its score.  A round is one join with the adjacency, which is partitioned
alike and read again each round, and one shuffle by target with partial sums; the plan grows by that much a round, not by copies of all rounds before.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkloom.sources.tables import cut

UNIT = 1_000_000_000


@dataclass(frozen=True)
class VoteSpec:
    """alpha in per cent; intra: divisor of same-site increments, 0 drops them; relay: they travel on but earn no score; prune: least increment sent on."""

    power: str = "site"
    alpha: int = 85
    intra: int = 4
    rounds: int = 8
    prune: int = 0
    relay: bool = False
    stop: float = 0.0
    cut_every: int = 10


def initial_power(nodes: DataFrame, spec: VoteSpec) -> DataFrame:
    """(id, inc)"""
    if spec.power == "page":
        return nodes.select("id", F.lit(UNIT).cast("long").alias("inc"))
    share = nodes.groupBy("site").agg(F.count(F.lit(1)).alias("n"))
    return nodes.join(share, "site").select("id", F.expr(f"{UNIT} div n").alias("inc"))


def adjacency(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(src, deg, outs: [(dst, same)]): out-lists are bounded by what one page links to, in-lists never form."""
    a = nodes.select(F.col("id").alias("src"), F.col("site").alias("site_a"))
    b = nodes.select(F.col("id").alias("dst"), F.col("site").alias("site_b"))
    e = edges.join(a, "src").join(b, "dst").select("src", F.struct("dst", (F.col("site_a") == F.col("site_b")).alias("same")).alias("o"))
    return e.groupBy("src").agg(F.count(F.lit(1)).alias("deg"), F.collect_list("o").alias("outs"))


def one_round(state: DataFrame, adj: DataFrame, spec: VoteSpec, keys: tuple[str, ...] = ("id",)) -> DataFrame:
    """(keys, inc, acc) after one more round."""
    share = f"inc * {spec.alpha} div (100 * deg)"
    own = {0: "0L", 1: share}.get(spec.intra, f"({share}) div {spec.intra}")
    credit = "0L" if spec.relay else own
    outs = f"transform(outs, o -> named_struct('id', o.dst, 'inc', if(o.same, {own}, {share}), 'acc', if(o.same, {credit}, {share})))"
    rows = f"concat(array(named_struct('id', id, 'inc', 0L, 'acc', acc)), if(inc > 0 and inc >= {spec.prune} and outs is not null, {outs}, array()))"
    rest = [k for k in keys if k != "id"]
    sent = state.join(adj, F.col("id") == F.col("src"), "left").select(*rest, F.explode(F.expr(rows)).alias("r"))
    return sent.select(*rest, "r.id", "r.inc", "r.acc").groupBy(*keys).agg(F.sum("inc").alias("inc"), F.sum("acc").alias("acc"))


def score(nodes: DataFrame, edges: DataFrame, spec: VoteSpec = VoteSpec(), power: DataFrame | None = None) -> DataFrame:
    """(id, score) after spec.rounds rounds, or fewer once the bound of all that could still come is under ``stop`` of the score sum.

    power: increments to start from (id, inc), or (criterion, id, inc) for several criteria in one run.
    """
    adj = adjacency(nodes, edges)
    state = (initial_power(nodes, spec) if power is None else power).withColumn("acc", F.col("inc"))
    keys = ("criterion", "id") if "criterion" in state.columns else ("id",)
    for k in range(1, spec.rounds + 1):
        state = one_round(state, adj, spec, keys)
        if k % spec.cut_every == 0 or spec.stop:
            state = cut(state)
        if spec.stop:
            mass, total = state.agg(F.sum("inc"), F.sum("acc")).first()
            if (mass or 0) * spec.alpha / (100 - spec.alpha) < spec.stop * (total or 1):
                break
    return state.select(*keys, F.col("acc").alias("score"))


def trace(nodes: DataFrame, edges: DataFrame, spec: VoteSpec = VoteSpec()) -> DataFrame:
    """(round, active, mass): pages that received something and how much, each round."""
    adj, state, out = cut(adjacency(nodes, edges)), initial_power(nodes, spec).withColumn("acc", F.col("inc")), None
    for k in range(spec.rounds + 1):
        state = cut(one_round(state, adj, spec) if k else state)
        row = state.agg(F.lit(k).alias("round"), F.sum((F.col("inc") > 0).cast("long")).alias("active"), F.sum("inc").alias("mass"))
        out = row if out is None else out.unionByName(row)
    return out


def push(start: DataFrame, nodes: DataFrame, edges: DataFrame, spec: VoteSpec) -> DataFrame:
    """Sum of all increments that (id, inc) sets off, as doubles and with either sign."""
    adj = cut(adjacency(nodes, edges))
    own = 0.0 if spec.intra == 0 else 1.0 / spec.intra
    rows = f"concat(array(named_struct('id', id, 'inc', 0D, 'acc', acc)), if(outs is null, array(), transform(outs, o -> named_struct('id', o.dst, 'inc', inc * {spec.alpha / 100} / deg * if(o.same, {own}D, 1D), 'acc', inc * {spec.alpha / 100} / deg * if(o.same, {own}D, 1D)))))"
    state = start.select("id", F.col("inc").cast("double").alias("inc"), F.col("inc").cast("double").alias("acc"))
    for k in range(1, spec.rounds + 1):
        sent = state.join(adj, F.col("id") == F.col("src"), "left").select(F.explode(F.expr(rows)).alias("r")).select("r.*")
        state = sent.groupBy("id").agg(F.sum("inc").alias("inc"), F.sum("acc").alias("acc"))
        if k % spec.cut_every == 0:
            state = cut(state)
    return state.select("id", F.col("acc").alias("score"))


def update(old_score: DataFrame, nodes: DataFrame, old_edges: DataFrame, new_edges: DataFrame, spec: VoteSpec) -> DataFrame:
    """Scores after links came or went, from the old scores: only the difference that changed pages send is pushed on."""
    changed = old_edges.exceptAll(new_edges).unionByName(new_edges.exceptAll(old_edges)).select("src").distinct()
    once = VoteSpec(alpha=spec.alpha, intra=spec.intra, rounds=1)

    def sends(edges: DataFrame, sign: int) -> DataFrame:
        some = edges.join(changed, "src", "left_semi")
        start = old_score.join(changed.withColumnRenamed("src", "id"), "id", "left_semi").select("id", F.col("score").alias("inc"))
        got = push(start, nodes, some, once).withColumnRenamed("score", "inc").join(start.withColumnRenamed("inc", "own"), "id", "left")
        return got.select("id", (sign * (F.col("inc") - F.coalesce("own", F.lit(0.0)))).alias("inc"))

    diff = sends(new_edges, 1).unionByName(sends(old_edges, -1)).groupBy("id").agg(F.sum("inc").alias("inc"))
    more = push(diff, nodes, new_edges, spec).withColumnRenamed("score", "more")
    return old_score.join(more, "id", "full").select("id", (F.coalesce("score", F.lit(0.0)) + F.coalesce("more", F.lit(0.0))).alias("score"))


def hits(edges: DataFrame, rounds: int = 10) -> DataFrame:
    """(id, kind, weight): hubs and authorities, each kind with weights of sum 1."""
    auth = cut(edges.select(F.col("dst").alias("id")).distinct().withColumn("w", F.lit(1.0)))
    hub = auth.limit(0)
    for _ in range(rounds):
        hub = edges.join(auth, F.col("dst") == F.col("id")).groupBy(F.col("src").alias("id")).agg(F.sum("w").alias("w"))
        auth = edges.join(hub, F.col("src") == F.col("id")).groupBy(F.col("dst").alias("id")).agg(F.sum("w").alias("w"))
        auth = cut(auth.crossJoin(F.broadcast(auth.agg(F.sum("w").alias("s")))).select("id", (F.col("w") / F.col("s")).alias("w")))
    hub = hub.crossJoin(F.broadcast(hub.agg(F.sum("w").alias("s")))).select("id", F.lit("hub").alias("kind"), (F.col("w") / F.col("s")).alias("weight"))
    return hub.unionByName(auth.select("id", F.lit("authority").alias("kind"), F.col("w").alias("weight")))
