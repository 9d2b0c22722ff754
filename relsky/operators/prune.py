"""Pruning of objects that cannot reach the threshold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from relsky.functions import exprs as X
from relsky.operators.regions import shadows
from relsky.operators.skyline import corner_band

MOST_SETTERS = 100_000


MOST_A_QUERY = 10_000


def setters(framed: DataFrame, d: int, own: bool, edge: str = "open", most: int = MOST_SETTERS, many: bool = False, a_query: int = MOST_A_QUERY) -> DataFrame:
    """Shadows to prune with. ``own``: the objects pruned are those that cast the shadows, so an
    object's only rival must be kept as well (the 2-skyband); otherwise the skyline of corners will do.

    At most ``most`` are used, the nearest ones: any subset is sound, it only prunes less. So the
    broadcast side of the pruning join has a fixed bound. With ``many`` queries each has a bound of its own,
    ``a_query``, and the pruning join is not a broadcast unless the frame turns out to be small.
    """
    band = corner_band(shadows(framed, d, edge), d, 2 if own else 1)
    near = sum((F.col(f"dist_{i}") for i in range(d)), F.lit(0.0))
    if many:
        place = F.row_number().over(W.partitionBy("query_id").orderBy(near, "object_id"))
        return band.withColumn("place", place).filter(F.col("place") <= a_query).drop("place")
    return band.orderBy(near, "object_id").limit(most)


def _pruned_join(boxes: DataFrame, setter: DataFrame, d: int, own: bool, how: str, low="lo", high="hi", ties="weak", many=False) -> DataFrame:
    lo, hi, qlo, qhi = (X.dims(p, d) for p in (low, high, "qlo", "qhi"))
    target = boxes.withColumn("orthant", X.orthant(lo, hi, qlo, qhi, "open"))
    s = setter.select(F.col("query_id").alias("s_query"), F.col("object_id").alias("s_id"), F.col("orthant").alias("s_orthant"), *(F.col(f"m_{i}") for i in range(d)))
    hit = (F.col("query_id") == F.col("s_query")) & (F.col("orthant") == F.col("s_orthant")) & X.in_shadow(lo, hi, X.dims("m", d), F.col("s_orthant"), ties)
    if own:
        hit = hit & (F.col("s_id") != F.col("object_id"))
    return target.join(s if many else F.broadcast(s), hit, how).drop("orthant")


def survivors(framed: DataFrame, setter: DataFrame, d: int, own: bool, low="lo", high="hi", ties="weak", many=False) -> DataFrame:
    """Objects whose box is in no shadow (boxes under other names: core boxes). ``many``: as for the setters."""
    return _pruned_join(framed, setter, d, own, "left_anti", low, high, ties, many)


def pruned(framed: DataFrame, setter: DataFrame, d: int, own: bool, low="lo", high="hi", ties="weak") -> DataFrame:
    return _pruned_join(framed, setter, d, own, "left_semi", low, high, ties)


def core_survivors(framed: DataFrame, core: DataFrame, beta: float, setter: DataFrame, d: int, own: bool, many: bool = False) -> DataFrame:
    """Objects whose core box for ``beta`` is in no shadow; an object without a stored core box survives."""
    c = core.filter(F.col("beta") == F.lit(float(beta))).select(F.col("object_id").alias("c_id"), *(F.col(f"c{p}_{i}") for p in ("lo", "hi") for i in range(d)))
    joined = framed.join(c, F.col("object_id") == F.col("c_id"), "left")
    joined = joined.withColumns({f"c{p}_{i}": F.coalesce(F.col(f"c{p}_{i}"), F.col(f"{p}_{i}")) for p in ("lo", "hi") for i in range(d)})
    left = survivors(joined, setter, d, own, "clo", "chi", many=many)
    return left.select(*framed.columns)


def mass_survivors(framed: DataFrame, samples: DataFrame, setter: DataFrame, d: int, alpha: float, own: bool) -> DataFrame:
    """A stronger test: the samples inside the union of shadows count together; an object goes when
    the mass outside is below alpha."""
    x = samples.select("object_id", "sample_id", "w", *(F.col(f"x_{i}") for i in range(d)))
    points = framed.select("query_id", "object_id", *(F.col(f"{p}_{i}") for p in ("qlo", "qhi") for i in range(d))).join(x, "object_id")
    points = points.withColumns({f"{p}_{i}": F.col(f"x_{i}") for p in ("lo", "hi") for i in range(d)})
    outside = survivors(points, setter, d, own).groupBy("query_id", "object_id").agg(F.sum("w").alias("outside"))
    return framed.join(outside.filter(F.col("outside") >= alpha - 1e-9).select("query_id", "object_id"), ["query_id", "object_id"], "left_semi")
