"""Exact nearest vectors by cosine: products of blocks of rows leave out what can't be among the best, the rest is computed as SQL does.

Sums run in the order of the vector's places and similarities are rounded to six places, half away from zero, so results are those of a loop over all pairs
byte by byte.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Rows of a block of queries and of partners (partners: fewer at first, when little is known of the best), pairs computed at once.
QUERIES, PARTNERS, FIRST, PAIRS = 256, 1024, 64, 1 << 16
#: Half of the last place of a similarity, and more than products of blocks are wrong by.
HALF, SLACK = 5e-7, 1e-9
#: Lengths between which squares neither overflow nor vanish; vectors of other lengths are never left out.
SHORT, LONG = 1e-100, 1e100
NONE = np.iinfo(np.int64).max


def added(x: np.ndarray) -> np.ndarray:
    """Sum of each row, one place after another from zero."""
    return np.cumsum(x, axis=1)[:, -1] + 0.0 if x.shape[1] else np.zeros(len(x))


def rounded(x: np.ndarray) -> np.ndarray:
    y = x * 1e6
    whole = np.trunc(y)
    y = (whole + np.copysign(1.0, y) * (np.abs(y - whole) >= 0.5)) / 1e6
    return np.where(np.isfinite(y), y, x)


def by_length(column: pa.Array) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """By length of vector the rows and their matrix; rows of a null vector, or of one with a null, stand under -1."""
    lengths = pc.fill_null(pc.list_value_length(column), -1).to_numpy(zero_copy_only=False).astype(np.int64)
    flat, start = column.flatten(), np.concatenate([[0], np.cumsum(np.maximum(lengths, 0))])
    values = flat.to_numpy(zero_copy_only=False).astype(np.float64)
    if flat.null_count:
        lengths[np.searchsorted(start, np.flatnonzero(flat.is_null().to_numpy(zero_copy_only=False)), "right") - 1] = -1
    out = {}
    for d in np.unique(lengths).tolist():
        rows = np.flatnonzero(lengths == d)
        out[d] = rows, values[start[rows][:, None] + np.arange(max(d, 0))]
    return out


def units(m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lengths, and the vectors at length one, or of NaN where their length is out of bounds."""
    length = np.sqrt(added(m * m))
    return length, m / np.where((length > SHORT) & (length < LONG), length, np.nan)[:, None]


class Group:
    """Queries, and the k best partners of each so far.  Partners come in rising order of id, so a later one of equal similarity is no better."""

    def __init__(self, k: int, ids: np.ndarray, column: pa.Array):
        self.k, self.ids, self.own = k, ids, {}
        self.sim, self.dst = np.full((len(ids), k), -np.inf), np.full((len(ids), k), NONE)
        for d, (rows, m) in by_length(column).items():
            self.own[d] = rows, m, *units(m)
        self.seen: dict[int, int] = {}
        self.least: dict[int, list[int]] = {}

    def add(self, ids: np.ndarray, column: pa.Array) -> None:
        for d, (rows, m) in by_length(column).items():
            here = ids[rows]
            least = self.least.setdefault(d, [])  # 2k of them, of one id k at most: k are left without any one id
            for x in here.tolist():
                if len(least) == 2 * self.k:
                    break
                if least[-self.k :] != [x] * self.k:
                    least.append(x)
            if d < 0 or d not in self.own:
                continue
            length, unit = units(m)
            at = 0
            while at < len(rows):
                to = at + min(PARTNERS, max(FIRST, self.seen.get(d, 0)))
                self._block(d, here[at:to], m[at:to], length[at:to], unit[at:to])
                self.seen[d] = self.seen.get(d, 0) + len(here[at:to])
                at = to

    def _block(self, d: int, ids: np.ndarray, m: np.ndarray, length: np.ndarray, unit: np.ndarray) -> None:
        all_rows, q, q_length, q_unit = self.own[d]
        for s in range(0, len(all_rows), QUERIES):
            rows = all_rows[s : s + QUERIES]
            near = q_unit[s : s + QUERIES] @ unit.T
            low, high = np.searchsorted(ids, self.ids[rows], "left"), np.searchsorted(ids, self.ids[rows], "right")
            for x in np.flatnonzero(low < high):
                near[x, low[x] : high[x]] = -np.inf
            last = self.sim[rows, -1]
            bound = last + (HALF - SLACK)
            some = np.flatnonzero(~(near.max(axis=1) <= bound) & ~np.isnan(last))  # NaN is above all
            if not len(some):
                continue
            near = near[some]
            hit = ~(near <= bound[some][:, None])
            many = np.flatnonzero(hit.sum(axis=1) > 4 * self.k)
            if len(many):  # what is below the k-th best of the block by more than the last place isn't among the best either
                least = np.partition(np.where(np.isnan(near[many]), -np.inf, near[many]), -min(self.k, len(ids)), axis=1)[:, -min(self.k, len(ids))]
                hit[many] &= ~(near[many] < (least - 2 * HALF - 2 * SLACK)[:, None])
            i, j = np.nonzero(hit)
            i = some[i] + s
            for p in range(0, len(i), PAIRS):
                a, b = i[p : p + PAIRS], j[p : p + PAIRS]
                self._best(all_rows[a], rounded(added(q[a] * m[b]) / (q_length[a] * length[b])), ids[b])

    def _best(self, rows: np.ndarray, sim: np.ndarray, dst: np.ndarray) -> None:
        met = np.unique(rows)
        rows = np.concatenate([np.repeat(met, self.k), rows])
        sim, dst = np.concatenate([self.sim[met].ravel(), sim]), np.concatenate([self.dst[met].ravel(), dst])
        no = np.isnan(sim)
        order = np.lexsort((dst, -np.where(no, 0, sim), ~no, rows))
        first = np.searchsorted(rows[order], met)[:, None] + np.arange(self.k)
        self.sim[met], self.dst[met] = sim[order][first], dst[order][first]

    def result(self) -> pa.RecordBatch:
        """(src, dst, sim): the best; where they are fewer than k, those of least id among partners of no similarity (null) besides."""
        full = self.sim != -np.inf
        src, dst, sim = np.repeat(self.ids, self.k)[full.ravel()], self.dst[full], self.sim[full]
        own = np.full(len(self.ids), -1)
        for d, (rows, *_) in self.own.items():
            own[rows] = d
        more: tuple[list[int], list[int]] = [], []
        for x in np.flatnonzero(~full[:, -1]):
            others = sorted(y for d, least in self.least.items() if d < 0 or d != own[x] for y in least if y != self.ids[x])[: self.k - int(full[x].sum())]
            more[0].extend([self.ids[x]] * len(others))
            more[1].extend(others)
        nulls = pa.nulls(len(more[0]), pa.float64())
        return pa.record_batch(
            [pa.array(np.concatenate([src, np.array(more[0], np.int64)])), pa.array(np.concatenate([dst, np.array(more[1], np.int64)])), pa.concat_arrays([pa.array(sim, pa.float64(), from_pandas=False), nulls])], ["src", "dst", "sim"]
        )


def best(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """Rows (part, partner, id, e) in this order: of each part its queries, then all partners."""
    part, group, ids, vectors = None, None, [], []
    with np.errstate(all="ignore"):
        for batch in batches:
            parts, partner, own = (batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("part", "partner", "id"))
            e = batch.column(batch.schema.get_field_index("e"))
            cuts = [0, *(np.flatnonzero((np.diff(parts) != 0) | (np.diff(partner.astype(np.int8)) != 0)) + 1).tolist(), len(parts)]
            for a, b in zip(cuts, cuts[1:]):
                if a == b:
                    continue
                if parts[a] != part:
                    if group:
                        yield group.result()
                    part, group, ids, vectors = parts[a], None, [], []
                if not partner[a]:
                    ids.append(own[a:b])
                    vectors.append(e.slice(a, b - a))
                elif ids:
                    if group is None:
                        group, vectors = Group(k, np.concatenate(ids), pa.concat_arrays(vectors)), []
                    group.add(own[a:b], e.slice(a, b - a))
        if group:
            yield group.result()
