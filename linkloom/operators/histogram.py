"""Histograms whose inner boundaries move to where the values are, and what can be read off them."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def bucket(value: Column, bounds: list[int]) -> Column:
    """Number of inner bounds at or below value: a balanced tree of comparisons inside generated code."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(value < F.lit(bounds[mid]), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return tree(0, len(bounds))


@dataclass(frozen=True)
class Histogram:
    """Bucket i holds values from edges[i] up to below edges[i + 1]; the last also its upper edge."""

    edges: list[int]
    counts: list[int]
    sums: list[int]

    def count_ge(self, x: float) -> float:
        """Estimated number of values at or above x: whole buckets, and a share of x's own by a power law through the bucket's edges."""
        total = 0.0
        for lo, hi, n in zip(self.edges, self.edges[1:], self.counts):
            if x <= lo:
                total += n
            elif x < hi:
                a, b, c = math.log(max(lo, 1)), math.log(max(hi, 2)), math.log(max(x, 1))
                total += n * ((b - c) / (b - a) if b > a and lo >= 1 else (hi - x) / (hi - lo))
        return total

    def value_at(self, rank: float) -> float:
        """Least value that about ``rank`` values are at or above."""
        lo, hi = self.edges[0], self.edges[-1]
        for _ in range(60):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if self.count_ge(mid) > rank else (lo, mid)
        return hi


def _count(df: DataFrame, col: str, edges: list[int]) -> Histogram:
    v = F.col(col)
    rows = df.where(v.isNotNull()).groupBy(bucket(v, edges[1:-1]).alias("b")).agg(F.count(F.lit(1)).alias("n"), F.sum(v).alias("s")).collect()  # a row a bucket
    n, s = [0] * (len(edges) - 1), [0] * (len(edges) - 1)
    for r in rows:
        n[r["b"]], s[r["b"]] = r["n"], int(r["s"])
    return Histogram(edges, n, s)


def _moved(h: Histogram, buckets: int) -> list[int]:
    """Edges for the next pass: inside each bucket values are taken to follow a power law, and edges go where equal shares end."""
    total = sum(h.counts)
    edges = [h.edges[0]]
    cum, want, k = 0.0, total / buckets, 1
    for lo, hi, n in zip(h.edges, h.edges[1:], h.counts):
        while n and k < buckets and cum + n >= k * want:
            share = (k * want - cum) / n
            x = lo * (hi / lo) ** share if lo >= 1 else lo + (hi - lo) * share
            x = int(math.ceil(x))
            if edges[-1] < x < h.edges[-1]:
                edges.append(x)
            k += 1
        cum += n
    return [*edges, h.edges[-1]]


def fit(df: DataFrame, col: str, buckets: int = 32, passes: int = 3) -> Histogram | None:
    """Histogram of a whole-number column.  The first pass has geometric edges; each further pass moves them.  None without values."""
    lo, hi = df.agg(F.min(col), F.max(col)).first()
    if lo is None:
        return None
    lo, hi = int(lo), int(hi) + 1
    edges = sorted({lo, hi, *(int(lo + (hi - lo + 1) ** (i / buckets) - 1) for i in range(1, buckets))})
    edges = [e for e in edges if lo <= e <= hi]
    h = _count(df, col, edges)
    for _ in range(passes - 1):
        h = _count(df, col, _moved(h, buckets))
    return h


def fit_all(counts: DataFrame, buckets: int = 32, passes: int = 3) -> dict[str, Histogram]:
    """Histograms of several columns from (col, v, w), w times the value v of col.  A pass is one job for all columns; a row a column and bucket reaches the driver.

    The first pass needs no extremes: its edges are the powers of two, and it finds the extremes itself.
    """
    bits = F.length(F.bin(F.abs("v"))) * F.signum("v").cast("int")
    agg = [F.sum("w").alias("n"), F.sum(F.col("v") * F.col("w")).alias("s"), F.min("v").alias("lo"), F.max("v").alias("hi")]
    first: dict[str, list] = {}
    for r in counts.groupBy("col", bits.alias("b")).agg(*agg).collect():
        first.setdefault(r["col"], []).append((r["lo"], r["hi"], r["n"], r["s"]))
    found = {}
    for name, rows in first.items():
        rows.sort()
        found[name] = Histogram([r[0] for r in rows] + [rows[-1][1] + 1], [r[2] for r in rows], [int(r[3]) for r in rows])
    for _ in range(passes - 1):
        edges = {name: _moved(h, buckets) for name, h in found.items()}
        at = None
        for name, e in edges.items():
            b = F.when(F.col("col") == name, bucket(F.col("v"), e[1:-1]))
            at = b if at is None else F.coalesce(at, b)
        got = {name: ([0] * (len(e) - 1), [0] * (len(e) - 1)) for name, e in edges.items()}
        if got:
            for r in counts.groupBy("col", at.alias("b")).agg(*agg[:2]).collect():
                got[r["col"]][0][r["b"]], got[r["col"]][1][r["b"]] = r["n"], int(r["s"])
        found = {name: Histogram(edges[name], *got[name]) for name in edges}
    return found


def value_at_rank(df: DataFrame, col: str, rank: int) -> int | None:
    """The value that exactly ``rank`` values of a whole-number column (0 and more) are above, ties in between: the least of the ``rank + 1`` greatest.  None if there are fewer.

    Digits of twelve bits are settled from the top, each by one aggregate of at most 4,096 groups.
    """
    most = df.agg(F.max(col)).first()[0]
    if most is None:
        return None
    shift, head = max(0, (int(most).bit_length() - 1) // 12 * 12), 0
    while True:
        own = df.where(F.shiftright(F.col(col), shift + 12) == head) if shift + 12 < 63 else df
        rows = sorted(own.groupBy(F.shiftright(F.col(col), shift).alias("d")).agg(F.count(F.lit(1)).alias("n")).collect(), reverse=True)
        for r in rows:
            if rank < r["n"]:
                head = r["d"]
                break
            rank -= r["n"]
        else:
            return None
        if shift == 0:
            return int(head)
        shift -= 12


def power_law(h: Histogram) -> tuple[float, float]:
    """Exponent and intercept of ln(count at or above x) over ln x, least squares over edges."""
    pts, above = [], sum(h.counts)
    for x, n in zip(h.edges, h.counts):
        if x >= 1 and above > 0:
            pts.append((math.log(x), math.log(above)))
        above -= n
    if len(pts) < 2:
        return 0.0, 0.0
    mx, my = (sum(p[i] for p in pts) / len(pts) for i in (0, 1))
    var = sum((x - mx) ** 2 for x, _ in pts)
    slope = sum((x - mx) * (y - my) for x, y in pts) / var if var else 0.0
    return slope, my - slope * mx


def quantiser(h: Histogram, levels: int = 65536) -> tuple[list[int], list[int]]:
    """Edges and the code each begins with: codes are shared among buckets by their counts, so crowded stretches get finer codes."""
    total = sum(h.counts) or 1
    codes, cum = [], 0
    for n in h.counts:
        codes.append(cum * (levels - 1) // total)
        cum += n
    return h.edges, [*codes, levels - 1]


def code(value: Column, edges: list[int], codes: list[int]) -> Column:
    """The monotone code of a value, linear inside a bucket."""
    lo, hi = F.array(*map(F.lit, edges)), F.array(*map(F.lit, codes))
    b = bucket(value, edges[1:-1])
    e0, e1, c0, c1 = F.get(lo, b), F.get(lo, b + 1), F.get(hi, b), F.get(hi, b + 1)
    inside = F.least(F.greatest(value, e0), e1) - e0
    return (c0 + F.floor(inside * (c1 - c0) / F.greatest(e1 - e0, F.lit(1)))).cast("int")
