"""Shadows, core boxes and reach boxes of uncertain objects."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from relsky.functions import exprs as X


def with_query(objects: DataFrame, d: int, q) -> DataFrame:
    """Adds query_id and the query's sides. ``q``: a list of numbers, a pair of lists (a query box),
    or a DataFrame ``(query_id, q_i)`` / ``(query_id, qlo_i, qhi_i)`` of stated queries."""
    if isinstance(q, DataFrame):
        box = "qlo_0" in q.columns
        low, high = ("qlo", "qhi") if box else ("q", "q")
        named = q.select("query_id", *(F.col(f"{low}_{i}").alias(f"qlo_{i}") for i in range(d)), *(F.col(f"{high}_{i}").alias(f"qhi_{i}") for i in range(d)))
        return objects.crossJoin(F.broadcast(bounded(named, 10_000)))
    low, high = q if isinstance(q[0], list | tuple) else (q, q)
    if len(low) != d or len(high) != d:
        raise ValueError("the query has another number of dimensions")
    cols = {"query_id": F.lit(0).cast("long")}
    cols |= {f"qlo_{i}": F.lit(float(low[i])) for i in range(d)} | {f"qhi_{i}": F.lit(float(high[i])) for i in range(d)}
    return objects.withColumns(cols)


def bounded(small: DataFrame, most: int) -> DataFrame:
    """The frame, after a check that it has no more rows than may be broadcast."""
    if len(small.limit(most + 1).select(F.lit(1)).take(most + 1)) > most:
        raise ValueError(f"more than {most} rows; split the input")
    return small


def shadows(framed: DataFrame, d: int, edge: str = "open") -> DataFrame:
    """``(query_id, object_id, orthant, m_i, dist_i)`` of every object that casts a shadow."""
    lo, hi, qlo, qhi = (X.dims(p, d) for p in ("lo", "hi", "qlo", "qhi"))
    m = X.corner(lo, hi, qlo, qhi, edge)
    near = [F.when(s == 1, c - b).otherwise(a - c) for s, c, a, b in zip(X.sides(lo, hi, qlo, qhi, edge), m, qlo, qhi, strict=True)]
    return framed.select(
        "query_id", "object_id", X.orthant(lo, hi, qlo, qhi, edge).alias("orthant"),
        *(c.alias(f"m_{i}") for i, c in enumerate(m)), *(c.alias(f"dist_{i}") for i, c in enumerate(near)),
    ).filter("orthant is not null")


def reach_boxes(framed: DataFrame, d: int) -> DataFrame:
    low, high = X.reach_box(*(X.dims(p, d) for p in ("lo", "hi", "qlo", "qhi")))
    return framed.withColumns({f"rlo_{i}": c for i, c in enumerate(low)} | {f"rhi_{i}": c for i, c in enumerate(high)})


def core_box_scaled(objects: DataFrame, d: int, betas, extra=()) -> DataFrame:
    """Uniform boxes: each side shrunk about the centre so that the mass is 1 - beta. ``extra``: columns to carry."""
    betas_ = F.explode(F.array(*(F.lit(float(b)) for b in betas)))
    shrink = F.pow(1 - F.col("beta"), F.lit(1.0 / d)) / 2
    out = objects.withColumn("beta", betas_)
    mid, half = [(F.col(f"lo_{i}") + F.col(f"hi_{i}")) / 2 for i in range(d)], [(F.col(f"hi_{i}") - F.col(f"lo_{i}")) * shrink for i in range(d)]
    return out.select(
        *extra, "object_id", "beta", *((m - h).alias(f"clo_{i}") for i, (m, h) in enumerate(zip(mid, half, strict=True))),
        *((m + h).alias(f"chi_{i}") for i, (m, h) in enumerate(zip(mid, half, strict=True))), (1 - F.col("beta")).alias("mass"),
    )


def core_box_samples(objects: DataFrame, samples: DataFrame, d: int, betas) -> DataFrame:
    """Sampled objects: samples ranked by their distance from the box centre (the largest coordinate, in half
    widths), the nearest ones kept until they hold a mass of 1 - beta, and bounded. The ranks do not
    depend on beta, so the boxes are nested."""
    box = objects.select("object_id", *(F.col(f"{p}_{i}") for p in ("lo", "hi") for i in range(d)))
    off = [F.coalesce(F.abs(F.col(f"x_{i}") - (F.col(f"lo_{i}") + F.col(f"hi_{i}")) / 2) / F.nullif((F.col(f"hi_{i}") - F.col(f"lo_{i}")) / 2, F.lit(0.0)), F.lit(0.0)) for i in range(d)]
    ranked = samples.join(box, "object_id").withColumn("off", F.greatest(*off, F.lit(0.0)))
    ahead = F.coalesce(F.sum("w").over(W.partitionBy("object_id").orderBy("off", "sample_id").rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0))
    ranked = ranked.withColumn("ahead", ahead).withColumn("beta", F.explode(F.array(*(F.lit(float(b)) for b in betas))))
    kept = ranked.filter(F.col("ahead") < 1 - F.col("beta") - 1e-9)
    return kept.groupBy("object_id", "beta").agg(
        *(F.min(f"x_{i}").alias(f"clo_{i}") for i in range(d)), *(F.max(f"x_{i}").alias(f"chi_{i}") for i in range(d)), F.sum("w").alias("mass")
    )


def core_box_quantile(samples: DataFrame, d: int, betas) -> DataFrame:
    """Any margins: per dimension the samples outside of which, on either side, lies a mass of at most beta / 2d, so that the box
    keeps at least 1 - beta (union bound). The ends are samples themselves, weights and ties count; ``mass`` is what the box holds."""
    values = samples.select("object_id", "w", F.posexplode(F.array(*(F.col(f"x_{i}") for i in range(d)))).alias("dim", "x"))
    steps = values.groupBy("object_id", "dim", "x").agg(F.sum("w").alias("w"))
    line = W.partitionBy("object_id", "dim")
    below = F.coalesce(F.sum("w").over(line.orderBy("x").rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0))
    above = F.coalesce(F.sum("w").over(line.orderBy("x").rowsBetween(1, W.unboundedFollowing)), F.lit(0.0))
    total = F.sum("w").over(line)
    steps = steps.select("object_id", "dim", "x", (below / total).alias("below"), (above / total).alias("above"))
    steps = steps.withColumn("beta", F.explode(F.array(*(F.lit(float(b)) for b in betas))))
    cut = F.col("beta") / (2 * d) + 1e-9
    boxes = steps.groupBy("object_id", "beta").agg(
        *(F.max(F.when((F.col("dim") == i) & (F.col("below") <= cut), F.col("x"))).alias(f"clo_{i}") for i in range(d)),
        *(F.min(F.when((F.col("dim") == i) & (F.col("above") <= cut), F.col("x"))).alias(f"chi_{i}") for i in range(d)),
    )
    inside = X.every(F.col(f"x_{i}").between(F.col(f"clo_{i}"), F.col(f"chi_{i}")) for i in range(d))
    held = samples.join(boxes, "object_id").groupBy("object_id", "beta").agg((F.sum(F.when(inside, F.col("w")).otherwise(0.0)) / F.sum("w")).alias("mass"))
    return boxes.join(held, ["object_id", "beta"])


def pick_beta(alpha: float, betas) -> float:
    """The largest stored beta below alpha; 0 (spatial pruning) if there is none."""
    return max((float(b) for b in betas if b < alpha), default=0.0)
