"""Skylines and k-skybands: a pass in every task, one over salted groups of what is left, and one over what those leave."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from relsky.functions import exprs as X


MERGES = 16
BAND_BLOCK = 1024  # rows that are tested together against those kept


def band_rows(points: np.ndarray, k: int) -> np.ndarray:
    """Rows with fewer than k dominators. In order of the coordinate sum no row is dominated by a later
    one, and it is enough to count dominators among the rows kept (for k <= 2 always; in general a
    row with k dominators has k among the kept)."""
    order = np.lexsort((*points.T[::-1], points.sum(axis=1)))
    kept, coordinates = [], np.empty_like(points)
    for start in range(0, len(order), BAND_BLOCK):  # a block meets at once those kept before it
        some = order[start : start + BAND_BLOCK]
        for at in range(0, len(kept), 256):
            near = coordinates[at : min(at + 256, len(kept))]
            met = points[some][:, None, :]
            some = some[((near <= met).all(axis=2) & (near < met).any(axis=2)).sum(axis=1) < k]
        for i in some:
            p, so_far = points[i], coordinates[: len(kept)]
            below = (so_far <= p).all(axis=1) & (so_far < p).any(axis=1)
            if np.count_nonzero(below) < k:
                coordinates[len(kept)] = p
                kept.append(i)
    return np.sort(np.array(kept, dtype=np.int64))


def skyband(points: DataFrame, dims: list[str], k: int = 1, keys: list[str] | None = None) -> DataFrame:
    """Rows of ``points`` with fewer than ``k`` dominators within their key (smaller is better).

    Each task first drops the rows that have k dominators among its own, which is safe. What is left (tasks times band
    size) is merged in two rounds: by key and salt, ``MERGES`` groups a key at once, then by key, where at most
    ``MERGES`` bands meet, however many tasks there were. A session of no more shuffle partitions skips the first.
    """
    keys, names = keys or [], points.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for b in batches:
            held = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            held = reduced(held)
        if held is not None:
            yield from held.combine_chunks().to_batches()

    def reduced(rows: pa.Table) -> pa.Table:
        if rows.num_rows < 2:
            return rows
        values = np.column_stack([rows.column(c).to_numpy() for c in dims])
        groups = np.zeros(rows.num_rows, dtype=np.int64)
        for key in keys:
            groups = np.unique(np.column_stack([groups, rows.column(key).to_numpy()]), axis=0, return_inverse=True)[1].ravel()
        picked = [np.flatnonzero(groups == g)[band_rows(values[groups == g], k)] for g in np.unique(groups)]
        return rows.take(pa.array(np.sort(np.concatenate(picked))))

    local = points.select(*names).mapInArrow(run, points.schema)
    merged = local
    if int(points.sparkSession.conf.get("spark.sql.shuffle.partitions")) > MERGES:  # else no more bands than that meet anyway
        merged = local.repartition(*keys, F.pmod(F.xxhash64(*dims), F.lit(MERGES))).mapInArrow(run, points.schema)
    return (merged.repartition(*keys) if keys else merged.repartition(1)).mapInArrow(run, points.schema)


def static_skyline(df: DataFrame, dims: list[str]) -> DataFrame:
    if len(dims) == 2:
        return _skyline_2d(df, *dims)
    values = df.select(*df.columns, *(F.col(c).cast("double").alias(f"__{i}") for i, c in enumerate(dims)))
    return skyband(values, [f"__{i}" for i in range(len(dims))]).select(*df.columns)


def _skyline_2d(df: DataFrame, a: str, b: str) -> DataFrame:
    """Two dimensions: only the best b of each a can stay, and only where it beats every smaller a.
    The minimum per a is a partial aggregate and a running minimum over ranges of a, so no task orders all rows."""
    best = df.groupBy(F.col(a).alias("__a")).agg(F.min(b).alias("__b"))
    edge = best.withColumn("__slot", F.substring(F.md5(F.col("__a").cast("string")), 1, 2))
    local = W.partitionBy("__slot").orderBy("__a").rowsBetween(W.unboundedPreceding, -1)
    left = edge.withColumn("__m", F.min("__b").over(local)).filter("__m is null or __b < __m").select("__a", "__b")
    whole = W.orderBy("__a").rowsBetween(W.unboundedPreceding, -1)
    left = left.withColumn("__m", F.min("__b").over(whole)).filter("__m is null or __b < __m").select("__a", "__b")
    return df.join(left, (F.col(a) == F.col("__a")) & (F.col(b) == F.col("__b")), "left_semi")


def dynamic_skyline(df: DataFrame, dims: list[str], q, mapping=None) -> DataFrame:
    """Skyline of the coordinates relative to ``q``; ``mapping`` as in ``exprs.distances``."""
    point = [F.col(c).cast("double") for c in dims]
    relative = X.distances(point, X.literals(q), mapping)
    names = [f"__r{i}" for i in range(len(relative))]
    framed = df.withColumns(dict(zip(names, relative, strict=True)))
    return static_skyline(framed, names).select(*df.columns)


def corner_band(shadowed: DataFrame, d: int, k: int) -> DataFrame:
    """The shadows whose corner has fewer than k dominators in its orthant: k = 1 is the global skyline
    of the corners, k = 2 what pruning inside one dataset needs."""
    return skyband(shadowed, [f"dist_{i}" for i in range(d)], k, ["query_id", "orthant"])
