"""The methods from SQL: functions, a table function on small data, and cross-checks in pandas.

The engine itself works on Columns; what is here is for SQL users and for checks.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, LongType, StructType


def register(spark: SparkSession) -> None:
    """SQL functions with SQL bodies, so that they are planned like any expression, and the table function."""
    for name, ahead in (("relsky_dominates", ""), ("relsky_dominates_strict", " AND exists(zip_with(a, b, (x, y) -> x < y), z -> z)")):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS BOOLEAN RETURN forall(zip_with(a, b, (x, y) -> x <= y), z -> z){ahead}")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION relsky_near(p ARRAY<DOUBLE>, q ARRAY<DOUBLE>, u ARRAY<DOUBLE>) RETURNS BOOLEAN "
        "RETURN forall(arrays_zip(p, q, u), z -> abs(z.p - z.u) <= abs(z.q - z.u))"
    )
    spark.udtf.register("relsky_mono", SmallMono)
    spark.udf.register("relsky_hilbert", hilbert_key)


@pandas_udf(LongType())
def hilbert_key(x: pd.Series, y: pd.Series) -> pd.Series:
    """Place of cells (x, y), of at most 30 bits each, along the Hilbert curve."""
    return pd.Series(hilbert(x.to_numpy(np.int64), y.to_numpy(np.int64)))


def hilbert(x: np.ndarray, y: np.ndarray, bits: int = 30) -> np.ndarray:
    x, y, key = x.copy(), y.copy(), np.zeros(len(x), dtype=np.int64)
    for b in range(bits - 1, -1, -1):
        right, up = (x >> b) & 1, (y >> b) & 1
        key += ((3 * right) ^ up) << (2 * b)
        flip = (up == 0) & (right == 1)
        low = (1 << b) - 1
        x, y = x & low, y & low
        x, y = np.where(flip, low - x, x), np.where(flip, low - y, y)
        x, y = np.where(up == 0, y, x), np.where(up == 0, x, y)
    return key


def sample_probabilities(ids: np.ndarray, points: np.ndarray, weights: np.ndarray, q: np.ndarray) -> dict[int, float]:
    """The definition on arrays: for every object the weighted mean over its positions of the product
    over the others of one minus the share of their samples that are as near as ``q``."""
    names, group = np.unique(ids, return_inverse=True)
    total = np.bincount(group, weights)
    out = {}
    for k, name in enumerate(names):
        mean = 0.0
        for i in np.flatnonzero(group == k):
            hit = (np.abs(points - points[i]) <= np.abs(q - points[i])).all(axis=1)
            share = np.bincount(group[hit], weights[hit], len(names)) / total
            share[k] = 0.0
            mean += weights[i] * np.prod(1 - share)
        out[int(name)] = float(mean / total[k])
    return out


@udtf(returnType=StructType().add("object_id", LongType()).add("prob", DoubleType()))
class SmallMono:
    """``SELECT * FROM relsky_mono(TABLE(t) WITH SINGLE PARTITION, array(q...), alpha)`` where t has object_id,
    w and x (an array): the one-dataset query by definition. At most ``MOST`` rows; larger data is for ``plans.queries``."""

    MOST = 200_000

    def __init__(self):
        self.rows, self.q, self.alpha = [], None, None

    def eval(self, row, q, alpha):
        if len(self.rows) >= self.MOST:
            raise ValueError(f"more than {self.MOST} rows; use plans.queries.mono")
        self.rows.append((row["object_id"], row["w"], row["x"]))
        self.q, self.alpha = q, alpha

    def terminate(self):
        if self.rows:
            ids, w, x = zip(*self.rows, strict=True)
            found = sample_probabilities(np.array(ids), np.array(x, dtype=float), np.array(w, dtype=float), np.array(self.q, dtype=float))
            for k, p in found.items():
                if p >= self.alpha - 1e-12:
                    yield k, float(p)


def cogrouped_probabilities(points: DataFrame, helpers: DataFrame, d: int) -> DataFrame:
    """Refinement by grid cell: ``points(cell, object_id, us, w, x_i, q_i)`` against the helper samples dealt to the
    same cell ``(cell, p_id, w, p_i)``; each helper of a point must be in the point's cell. -> (object_id, prob)"""

    def refine(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        x, q = (left[[f"{n}_{i}" for i in range(d)]].to_numpy(float) for n in ("x", "q"))
        p, pw = right[[f"p_{i}" for i in range(d)]].to_numpy(float), right["w"].to_numpy(float)
        names, group = np.unique(right["p_id"].to_numpy(), return_inverse=True)
        keep = np.ones(len(left))
        for i in range(len(left)):
            hit = (np.abs(p - x[i]) <= np.abs(q[i] - x[i])).all(axis=1)
            if hit.any():
                share = np.bincount(group[hit], pw[hit], len(names))
                share[names == left["object_id"].iat[i]] = 0.0
                keep[i] = np.prod(1 - share)
        return pd.DataFrame({"object_id": left["object_id"], "part": keep * left["w"], "w": left["w"]})

    parts = points.groupBy("cell").cogroup(helpers.groupBy("cell")).applyInPandas(refine, "object_id long, part double, w double")
    return parts.groupBy("object_id").agg((F.sum("part") / F.sum("w")).alias("prob"))
