"""What a position's reach holds at least, and what follows for its probability.

A factor 1 - share is at most exp(-share), so the product over all rivals is at most exp(-m), where m is the weight of the
rivals' samples within reach. A histogram of the samples, with edges that lie denser towards the query, bounds m from below by the
cells that lie within the reach as a whole. A rival whose whole box is within reach makes the product zero. Both bounds come
from all samples; they only say which positions need no exact product.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

MOST_SPOTS = 16  # query points with a histogram
MOST_CELLS = 1 << 20  # of a histogram on the driver and in the tasks; beyond it edges are merged
OCTAVE = {1: 16, 2: 12, 3: 4, 4: 2}  # edges for each doubling of the distance from the query
FIRST, LAST = -30, 60  # powers of two between which edges lie
KILLERS = 256  # boxes that a position is tested against as a whole, nearest first
TOGETHER = 32  # of them at once
NOTHING = 1e-18  # a product below this share of alpha is lost in rounding


def spots_of(q, d: int, q_samples: int = 1) -> np.ndarray | None:
    """The query points of ``with_query``'s ``q`` as rows; None where there are too many."""
    if isinstance(q, DataFrame):
        low, high = ("qlo", "qhi") if "qlo_0" in q.columns else ("q", "q")
        rows = q.select(*(F.col(f"{p}_{i}").cast("double") for p in (low, high) for i in range(d))).distinct().limit(MOST_SPOTS + 1).collect()
        boxes = [(list(r[:d]), list(r[d:])) for r in rows]
    else:
        boxes = [tuple(q) if isinstance(q[0], list | tuple) else (q, q)]
    if not boxes or len(boxes) * q_samples**d > MOST_SPOTS:
        return None
    parts = np.stack(np.meshgrid(*[np.arange(q_samples)] * d, indexing="ij"), axis=-1).reshape(-1, d)
    return np.concatenate([np.array(a, dtype=float) + (np.array(b, dtype=float) - np.array(a, dtype=float)) * (parts + 0.5) / q_samples for a, b in boxes])


def nearest(q: np.ndarray, spots: np.ndarray) -> np.ndarray:
    """The number of the query point that each row of ``q`` is."""
    found, best = np.zeros(len(q), dtype=np.int64), np.abs(q - spots[0]).sum(axis=1) if len(spots) > 1 else None
    for k in range(1, len(spots)):
        away = np.abs(q - spots[k]).sum(axis=1)
        found[away < best] = k
        best = np.minimum(best, away)
    return found


def _edges(spot: float, d: int) -> np.ndarray:
    away = 2.0 ** (np.arange(FIRST * OCTAVE.get(d, 1), LAST * OCTAVE.get(d, 1) + 1) / OCTAVE.get(d, 1))
    return np.unique(np.concatenate([spot - away, [spot], spot + away]))


class Histogram:
    """Weights per cell of a grid, summed up from the low corner: cells ``edges[k] <= x < edges[k + 1]``."""

    def __init__(self, edges: list[np.ndarray], cells: np.ndarray, weights: np.ndarray):
        used = [(int(c.min()), int(c.max()) + 2) if len(c) else (0, 1) for c in cells.T]
        cut = [e[a:b] for e, (a, b) in zip(edges, used, strict=True)]
        at = [c - a for c, (a, _) in zip(cells.T, used, strict=True)]
        while math.prod(len(e) for e in cut) > MOST_CELLS:  # edges are merged in pairs in the dimension that has most of them
            i = max(range(len(cut)), key=lambda k: len(cut[k]))
            keep = np.unique([*range(0, len(cut[i]), 2), len(cut[i]) - 1])
            at[i] = np.searchsorted(keep, at[i], "right") - 1
            cut[i] = cut[i][keep]
        self.edges = cut
        self.sums = np.zeros([len(e) for e in cut])
        np.add.at(self.sums, tuple(a + 1 for a in at), weights)
        for i in range(len(cut)):
            np.cumsum(self.sums, axis=i, out=self.sums)

    def least(self, x: np.ndarray, reach: np.ndarray, ties: str) -> np.ndarray:
        """A lower bound of the weight of the samples p with abs(p - x) <= reach: both ends of a cell are tested as a sample
        would be, and what lies between them is no further off."""
        within = np.less if ties == "strict" else np.less_equal
        ends = []
        for i, e in enumerate(self.edges):
            first = np.searchsorted(e, x[:, i] - reach[:, i])
            last = np.searchsorted(e, x[:, i] + reach[:, i], "right") - 1
            for _ in range(2):  # rounding puts an end off by one at most; one more is harmless
                first = first + ~within(np.abs(e[np.minimum(first, len(e) - 1)] - x[:, i]), reach[:, i])
                last = last - ~within(np.abs(e[np.maximum(last, 0)] - x[:, i]), reach[:, i])
            first, last = np.minimum(first, len(e) - 1), np.clip(last, 0, len(e) - 1)
            fine = within(np.abs(e[first] - x[:, i]), reach[:, i]) & within(np.abs(e[last] - x[:, i]), reach[:, i])
            ends.append((first, np.where(fine, np.maximum(first, last), first)))
        total = np.zeros(len(x))
        for corner in range(1 << len(ends)):
            high = [(corner >> i) & 1 for i in range(len(ends))]
            total += (-1) ** (len(ends) - sum(high)) * self.sums[tuple(b if up else a for up, (a, b) in zip(high, ends, strict=True))]
        return total


def histograms(helpers: DataFrame, spots: np.ndarray, d: int) -> list[Histogram]:
    """One for each query point, over all samples; what comes to the driver are the cells that hold any."""
    edges = [[_edges(s[i], d) for i in range(d)] for s in spots]
    shared = helpers.sparkSession.sparkContext.broadcast(edges)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list] = [[] for _ in shared.value]

        def merged(parts):
            flat, at = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
            return flat, np.bincount(at.ravel(), np.concatenate([p[1] for p in parts]), len(flat))

        for b in batches:
            w = b.column(d).to_numpy(zero_copy_only=False)
            for k, grid in enumerate(shared.value):
                flat, fine = np.zeros(len(w), dtype=np.int64), np.ones(len(w), dtype=bool)
                for i, e in enumerate(grid):
                    x = b.column(i).to_numpy(zero_copy_only=False)
                    at = np.searchsorted(e, x, "right") - 1
                    fine &= (at >= 0) & (at < len(e) - 1) & np.isfinite(x)
                    flat = flat * len(e) + at
                held[k].append(merged([(flat[fine], w[fine])]))
                if len(held[k]) > 16:
                    held[k] = [merged(held[k])]
        for k, parts in enumerate(held):
            if parts:
                flat, sums = merged(parts)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(flat), k)), pa.array(flat), pa.array(sums)], names=["spot", "cell", "w"])

    x = helpers.select(*(F.col(f"x_{i}").cast("double") for i in range(d)), F.col("w").cast("double"))
    rows = x.mapInArrow(run, "spot long, cell long, w double").groupBy("spot", "cell").agg(F.sum("w").alias("w")).toArrow()
    spot, flat, w = (rows.column(c).to_numpy() for c in ("spot", "cell", "w"))
    out = []
    for k, grid in enumerate(edges):
        mine = flat[spot == k]
        cells = np.zeros((len(mine), d), dtype=np.int64)
        for i in range(d - 1, -1, -1):
            cells[:, i], mine = mine % len(grid[i]), mine // len(grid[i])
        out.append(Histogram(grid, cells, w[spot == k]))
    return out


def killers(objects: DataFrame, spots: np.ndarray, d: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each query point the boxes whose shadows begin nearest to it: (ids, lows, highs)."""
    from relsky.operators import prune as P
    from relsky.operators.regions import with_query

    spark = objects.sparkSession
    at = spark.createDataFrame([(k, *map(float, s)) for k, s in enumerate(spots)], ", ".join(["query_id long", *(f"q_{i} double" for i in range(d))]))
    sides = [f"{p}_{i}" for p in ("lo", "hi") for i in range(d)]
    near = P.setters(with_query(objects.select("object_id", *sides), d, at), d, True, many=True, a_query=KILLERS).select("query_id", "object_id")
    rows = objects.select("object_id", *sides).join(F.broadcast(near), "object_id").select("query_id", "object_id", *sides).toArrow()
    spot, ids = rows.column(0).to_numpy(), rows.column(1).to_numpy()
    low, high = (np.column_stack([rows.column(2 + k * d + i).to_numpy() for i in range(d)]).reshape(-1, d) for k in (0, 1))
    return [(ids[spot == k], low[spot == k], high[spot == k]) for k in range(len(spots))]


def hopeful_objects(left: DataFrame, grids: list[Histogram], d: int, own: bool, alpha: float, spots: np.ndarray, q_samples: int = 1) -> DataFrame:
    """``(query_id, object_id, qlo_i, qhi_i)`` of the objects that may reach alpha. The point of a box that is nearest to the query reaches no further than
    any other point of it, so what it reaches bounds them all. Its reach is taken a little shorter: rounding is none of its concern."""
    sides, ends = [f"{p}_{i}" for p in ("lo", "hi") for i in range(d)], [f"{p}_{i}" for p in ("qlo", "qhi") for i in range(d)]
    parts = np.stack(np.meshgrid(*[np.arange(q_samples)] * d, indexing="ij"), axis=-1).reshape(-1, d)
    shared = left.sparkSession.sparkContext.broadcast((grids, spots))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grids, at = shared.value
        for b in batches:
            low, high, qlow, qhigh = (np.column_stack([b.column(f"{p}_{i}").to_numpy(zero_copy_only=False) for i in range(d)]) for p in ("lo", "hi", "qlo", "qhi"))
            top = np.zeros(b.num_rows)
            for part in parts:
                q = qlow + (qhigh - qlow) * (part + 0.5) / q_samples
                spot = nearest(q, at)
                for k in np.unique(spot):
                    mine = np.flatnonzero(spot == k)
                    x = np.clip(at[k], low[mine], high[mine])
                    reach = np.abs(at[k] - x)
                    reach = np.where(reach > 1e-6 * (np.abs(x) + np.abs(at[k])), reach * (1 - 1e-9), -1.0)
                    top[mine] += np.exp(np.minimum(0.0, float(own) + 1e-6 - grids[k].least(x, reach, "weak"))) / len(parts)
            yield b.filter(pa.array(~(top < alpha - 2e-12))).select(["query_id", "object_id", *ends])

    rows = left.select("query_id", "object_id", *(F.col(c).cast("double").alias(c) for c in (*sides, *ends)))
    return rows.mapInArrow(run, rows.select("query_id", "object_id", *ends).schema)


def hopeful(points: DataFrame, grids: list[Histogram], objects: DataFrame, d: int, own: bool, ties: str, alpha: float, spots: np.ndarray, q_samples: int = 1) -> DataFrame:
    """The positions that can still matter, with ``n`` and ``total``, the number and weight of all positions of their object. Objects
    whose bounds add up to less than alpha have none; a position that is left out has a product that rounding would lose. With
    ``q_samples`` the points come with the sides of the query's box (qlo_i, qhi_i), and a row stands for one position with every part of it."""
    keys = ["query_id", "object_id", "us", "qs"]
    numbers = [f"{n}_{i}" for n in ("x", "q") for i in range(d)]
    sides = numbers if q_samples == 1 else [f"{n}_{i}" for n in ("x", "qlo", "qhi") for i in range(d)]
    parts = np.stack(np.meshgrid(*[np.arange(q_samples)] * d, indexing="ij"), axis=-1).reshape(-1, d)
    spark = points.sparkSession
    shared = spark.sparkContext.broadcast((grids, killers(objects, spots, d), spots))

    def placed(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        if q_samples == 1:
            yield b
            return
        for k, part in enumerate(parts):
            cut = b.select([*(n for n in keys if n != "qs"), "w", *(f"x_{i}" for i in range(d))]).append_column("qs", pa.array(np.full(b.num_rows, k)))
            for i in range(d):
                low, high = (b.column(f"{n}_{i}").to_numpy(zero_copy_only=False) for n in ("qlo", "qhi"))
                cut = cut.append_column(f"q_{i}", pa.array(low + (high - low) * (part[i] + 0.5) / q_samples))
            yield cut.select([*keys, "w", *numbers])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            gone = []
            for b in placed(whole) if whole.num_rows else ():
                rows, alive = bounded(b)
                yield from rows.filter(pa.array(alive)).to_batches()
                gone.append(rows.filter(pa.array(~alive)))
            if not gone:
                continue
            rest = pa.concat_tables(gone).group_by(["query_id", "object_id"]).aggregate([("n", "sum"), ("total", "sum"), ("bound", "sum")])
            if rest.num_rows:
                blank = {f.name: pa.nulls(rest.num_rows, f.type) for f in gone[0].schema}
                blank |= {"query_id": rest.column("query_id"), "object_id": rest.column("object_id"), **{c: rest.column(f"{c}_sum") for c in ("n", "total", "bound")}}
                yield from pa.table(blank, schema=gone[0].schema).to_batches()

    def bounded(b: pa.RecordBatch) -> tuple[pa.Table, np.ndarray]:
        grids, boxes, at = shared.value
        column = lambda name: b.column(b.schema.get_field_index(name)).to_numpy(zero_copy_only=False)
        owner, w = column("object_id"), column("w")
        x, q = (np.column_stack([column(f"{n}_{i}") for i in range(d)]) for n in ("x", "q"))
        reach, top = np.abs(q - x), np.ones(len(w))
        spot = nearest(q, at)
        for k in np.unique(spot):
            mine = np.flatnonzero(spot == k)
            top[mine] = np.exp(np.minimum(0.0, float(own) + 1e-6 - grids[k].least(x[mine], reach[mine], ties)))
            mine = mine[top[mine] >= alpha * NOTHING]
            names, low, high = boxes[k]
            for first in range(0, len(names), TOGETHER):
                some = slice(first, first + TOGETHER)
                gone = np.zeros(len(mine), dtype=bool)
                for part in (slice(i, i + 8192) for i in range(0, len(mine), 8192)):
                    m = mine[part]
                    hit = owner[m][:, None] != names[some][None, :] if own else np.ones((len(m), len(names[some])), dtype=bool)
                    for i in range(d):
                        far = np.maximum(np.abs(low[some, i][None, :] - x[m, i][:, None]), np.abs(high[some, i][None, :] - x[m, i][:, None]))
                        hit &= (far < reach[m, i][:, None]) if ties == "strict" else (far <= reach[m, i][:, None])
                    gone[part] = hit.any(axis=1)
                top[mine[gone]] = 0.0
                mine = mine[~gone]
        alive = top >= alpha * NOTHING
        rows = pa.Table.from_batches([b]).append_column("n", pa.array(np.ones(len(w), dtype=np.int64))).append_column("total", pa.array(w)).append_column("bound", pa.array(w * top))
        return rows, alive

    schema = ", ".join([*(f"{k} long" for k in keys), "w double", *(f"{c} double" for c in numbers), "n long", "total double", "bound double"])
    rows = points.select(*(F.col(k).cast("long").alias(k) for k in keys if k in points.columns), F.col("w").cast("double").alias("w"), *(F.col(c).cast("double").alias(c) for c in sides)).mapInArrow(run, schema)
    mine = Window.partitionBy("query_id", "object_id")
    rows = rows.withColumns({c: F.sum(c).over(mine) for c in ("n", "total", "bound")})
    left = rows.filter(F.col("us").isNotNull() & (F.col("bound") >= (alpha - 2e-12) * F.col("total")))
    return left.drop("bound")


def span(values: np.ndarray, x: np.ndarray, reach: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of sorted ``values`` the places, from and up to, with abs(value - x) <= reach, as floating point has it."""
    some, first = np.unique(values, return_index=True)
    starts, last = np.append(first, len(values)), len(some) - 1
    lo, hi = np.searchsorted(some, x - reach), np.searchsorted(some, x + reach, "right")
    near = lambda at: np.abs(some[np.clip(at, 0, last)] - x) <= reach
    for _ in range(2):  # rounding of the ends: one value at most
        down = (lo > 0) & near(lo - 1)
        lo = lo - down + (~down & (lo < hi) & ~near(lo))
        up = (hi <= last) & near(hi)
        hi = hi + up - (~up & (hi > lo) & ~near(hi - 1))
    return starts[lo], starts[np.maximum(lo, hi)]


class Counter2d:
    """Weights of points within rectangles, in as many steps as the number of points has bits: a wavelet matrix over the ranks of the second
    coordinate, in the order of the first."""

    def __init__(self, at: np.ndarray, weight: np.ndarray):
        order = np.argsort(at[:, 0], kind="stable")
        self.first, second, w = at[order, 0], at[order, 1], weight[order]
        by_second = np.argsort(second, kind="stable")
        self.second, self.levels = second[by_second], []
        rank = np.empty(len(w), dtype=np.int64)
        rank[by_second] = np.arange(len(w))
        for bit in range(len(w).bit_length() - 1, -1, -1):
            low = (rank >> bit) & 1 == 0
            self.levels.append((bit, np.append(0, np.cumsum(low)), np.append(0.0, np.cumsum(np.where(low, w, 0.0)))))
            split = np.concatenate([np.flatnonzero(low), np.flatnonzero(~low)])
            rank, w = rank[split], w[split]

    def _below(self, a: np.ndarray, b: np.ndarray, rank: np.ndarray) -> np.ndarray:
        total = np.zeros(len(a))
        for bit, zeros, weights in self.levels:
            up = ((rank >> bit) & 1).astype(bool)
            total += np.where(up, weights[b] - weights[a], 0.0)
            a, b = (np.where(up, zeros[-1] + k - zeros[k], zeros[k]) for k in (a, b))
        return total

    def weights(self, x: np.ndarray, reach: np.ndarray) -> np.ndarray:
        a, b = span(self.first, x[:, 0], reach[:, 0])
        low, high = span(self.second, x[:, 1], reach[:, 1])
        return self._below(a, b, high) - self._below(a, b, low)


def no_more(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a <= b in Spark's order, where NaN is the largest number (as it is to numpy's sort and searchsorted)."""
    return (a <= b) | np.isnan(b)


def met_weights(low: np.ndarray, high: np.ndarray, weight: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Of each reach box, from ``start`` to ``end``, the whole-numbered weight of the boxes that meet it, in one or two dimensions. Along each of
    them those that begin no later than it ends, less those that end before it starts, which began no later either: the
    product over two dimensions is four counts of the points in a quadrant."""
    total, turned = np.zeros(len(start), dtype=np.int64), ~no_more(low, high).all(axis=1)
    for k in np.flatnonzero(turned):  # a box that ends before it begins: one by one
        total += weight[k] * (no_more(low[k], end) & no_more(start, high[k])).all(axis=1)
    low, high, weight = low[~turned], high[~turned], weight[~turned]
    ends = ((low, end, "right", 1), (high, start, "left", -1))
    for points, at, side, sign in ends:
        first = np.argsort(points[:, 0], kind="stable")
        upto = np.searchsorted(points[first, 0], at[:, 0], side)
        if points.shape[1] == 1:
            total += sign * np.append(0, np.cumsum(weight[first]))[upto]
            continue
        for others, at_other, other_side, other_sign in ends:
            second = np.argsort(others[:, 1], kind="stable")
            total += sign * other_sign * _quadrants(first, second, weight, upto, np.searchsorted(others[second, 1], at_other[:, 1], other_side))
    return total


def _quadrants(first: np.ndarray, second: np.ndarray, weight: np.ndarray, upto: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """The weight of what is among the first ``upto`` of one order and the first ``rank`` of the other. The levels of ``Counter2d``, but one at
    a time, which all that is asked passes before the next is made."""
    n = len(first)
    total = np.where(upto == n, np.append(0, np.cumsum(weight[second]))[rank], np.where(rank == n, np.append(0, np.cumsum(weight[first]))[upto], 0))
    some = np.flatnonzero((upto > 0) & (upto < n) & (rank > 0) & (rank < n))
    if not len(some):
        return total
    ranks, w = np.empty(n, dtype=np.int64), weight[first]
    ranks[second] = np.arange(n)
    ranks = ranks[first]
    a, b, r, found = np.zeros(len(some), dtype=np.int64), upto[some], rank[some], np.zeros(len(some), dtype=np.int64)
    for bit in range(n.bit_length() - 1, -1, -1):
        low = (ranks >> bit) & 1 == 0
        zeros, weights = np.append(0, np.cumsum(low)), np.append(0, np.cumsum(np.where(low, w, 0)))
        up = (r >> bit) & 1 == 1
        found += np.where(up, weights[b] - weights[a], 0)
        a, b = (np.where(up, zeros[-1] + k - zeros[k], zeros[k]) for k in (a, b))
        split = np.concatenate([np.flatnonzero(low), np.flatnonzero(~low)])
        ranks, w = ranks[split], w[split]
    total[some] = found
    return total


def own_weights(ids: np.ndarray, low: np.ndarray, high: np.ndarray, weight: np.ndarray, owner: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """The part of ``met_weights`` that an object's own boxes have."""
    order, total = np.argsort(ids, kind="stable"), np.zeros(len(owner), dtype=np.int64)
    at, last = np.searchsorted(ids[order], owner), np.searchsorted(ids[order], owner, "right")
    while len(mine := np.flatnonzero(at < last)):  # as often as an id is repeated
        p = order[at[mine]]
        total[mine] += weight[p] * (no_more(low[p], end[mine]) & no_more(start[mine], high[p])).all(axis=1)
        at[mine] += 1
    return total


def stairs(x: np.ndarray, q: np.ndarray) -> list | None:
    """Per query point and sides of its first two dimensions: how far out the positions there reach in the second, for
    those that reach as far in the first. What lies above these stairs is within no position's reach."""
    if x.shape[1] < 2:
        return None
    spots = np.unique(q, axis=0)
    if len(spots) > MOST_SPOTS:
        return None
    out = []
    for s in spots:
        mine = (q == s).all(axis=1)
        away, slack = x[mine][:, :2] - s[:2], 1e-9 * (1 + np.abs(x[mine]).max() + np.abs(s).max())
        for sides in ((1, 1), (1, -1), (-1, 1), (-1, -1)):
            part = 2 * (away * sides)[((away * sides) >= 0).all(axis=1)]
            if len(part):
                part = part[np.argsort(part[:, 0])]
                out.append((s[:2], np.array(sides), part[:, 0], np.maximum.accumulate(part[::-1, 1])[::-1], slack))
    return out


def below(stairs_: list, p: np.ndarray) -> np.ndarray:
    fine = np.zeros(len(p), dtype=bool)
    for spot, sides, first, second, slack in stairs_:
        away = (p[:, :2] - spot) * sides
        at = np.searchsorted(first, away[:, 0] - slack)
        fine |= (away >= -slack).all(axis=1) & (at < len(first)) & (away[:, 1] <= second[np.minimum(at, len(first) - 1)] + slack)
    return fine
