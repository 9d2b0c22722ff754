"""Synthetic families of uncertain objects: uniform or skewed centres, uniform or bell-shaped radii.

Every random number is taken from the digest of an id and a salt, so another engine can rebuild the
same rows, and a rerun gives the same data on any cluster.
"""

from __future__ import annotations

from functools import reduce
from operator import mul

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relsky.functions.exprs import hash_uniform

FAMILIES = ("lUrU", "lUrG", "lSrU", "lSrG")
BELL = 12  # uniforms whose sum stands in for a normal number


def radius(key: Column, family: str, rmin: float, rmax: float, spread: str = "variance") -> Column:
    if family.endswith("rU"):
        return F.lit(float(rmin)) + F.lit(float(rmax - rmin)) * hash_uniform(key, "r")
    total = sum((hash_uniform(key, f"g{k}") for k in range(BELL)), F.lit(0.0)) - F.lit(BELL / 2)
    sigma = F.sqrt(F.lit((rmax - rmin) / 5.0)) if spread == "variance" else F.lit((rmax - rmin) / 5.0)
    return F.greatest(F.lit(float(rmin)), F.least(F.lit(float(rmax)), F.lit((rmin + rmax) / 2.0) + sigma * total))


def objects(base: DataFrame, key: Column, family: str, d: int, rmin: float = 0.0, rmax: float = 3.0, domain: float = 1000.0, spread: str = "variance", skew: int = 5) -> DataFrame:
    """Boxes inscribed in a sphere of the object's radius about its centre; skewed centres are uniform ones to the power ``skew``."""
    if family not in FAMILIES:
        raise ValueError(f"family is one of {FAMILIES}")
    out = base.select(key.cast("long").alias("object_id"))
    k = F.col("object_id")
    u = [hash_uniform(k, f"c{i}") for i in range(d)]
    centre = u if family.startswith("lU") else [reduce(mul, [x] * skew) for x in u]
    part = [hash_uniform(k, f"h{i}") + F.lit(0.05) for i in range(d)]
    names = {f"c_{i}": F.lit(float(domain)) * c for i, c in enumerate(centre)} | {f"h_{i}": h for i, h in enumerate(part)}
    out = out.withColumns(names).withColumn("r", radius(k, family, rmin, rmax, spread))
    length = F.sqrt(sum((F.col(f"h_{i}") * F.col(f"h_{i}") for i in range(d)), F.lit(0.0)))
    out = out.withColumn("length", length)
    half = [F.col(f"h_{i}") / F.col("length") * F.col("r") for i in range(d)]
    return out.select("object_id", *((F.col(f"c_{i}") - h).alias(f"lo_{i}") for i, h in enumerate(half)), *((F.col(f"c_{i}") + h).alias(f"hi_{i}") for i, h in enumerate(half)))


def draw_samples(boxes: DataFrame, d: int, n: int = 100) -> DataFrame:
    """``n`` positions in each box, equal weights."""
    rows = boxes.withColumn("sample_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))))
    key = F.concat_ws("/", F.col("object_id").cast("string"), F.col("sample_id").cast("string"))
    return rows.select("object_id", "sample_id", *((F.col(f"lo_{i}") + (F.col(f"hi_{i}") - F.col(f"lo_{i}")) * hash_uniform(key, f"s{i}")).alias(f"x_{i}") for i in range(d)), F.lit(1.0 / n).alias("w"))


def objects_sql(base: str, key: str, family: str, d: int, rmin=0.0, rmax=3.0, domain=1000.0, spread="variance", skew=5) -> str:
    """The same boxes as SQL."""
    u = lambda salt: f"(('0x' || substr(md5(concat(k, ':{salt}')), 1, 8))::BIGINT / 4294967296.0::DOUBLE)"
    c = [f"{float(domain)}::DOUBLE * " + ("*".join([u(f"c{i}")] * (1 if family.startswith("lU") else skew)) if family.startswith("lU") else "(" + "*".join([u(f"c{i}")] * skew) + ")") for i in range(d)]
    h = [f"({u(f'h{i}')} + 0.05::DOUBLE)" for i in range(d)]
    if family.endswith("rU"):
        r = f"{float(rmin)}::DOUBLE + {float(rmax - rmin)}::DOUBLE * {u('r')}"
    else:
        total = "(0.0::DOUBLE + " + " + ".join(u(f"g{k}") for k in range(BELL)) + f") - {BELL / 2}::DOUBLE"
        r = f"greatest({float(rmin)}::DOUBLE, least({float(rmax)}::DOUBLE, {(rmin + rmax) / 2.0}::DOUBLE + {"sqrt" if spread == "variance" else ""}({(rmax - rmin) / 5.0}::DOUBLE) * ({total})))"
    raw = ", ".join([f"{x} AS c_{i}" for i, x in enumerate(c)] + [f"{x} AS h_{i}" for i, x in enumerate(h)])
    length = "sqrt(0.0::DOUBLE + " + " + ".join(f"h_{i}*h_{i}" for i in range(d)) + ")"
    sides = ", ".join([f"c_{i} - h_{i} / len * r AS lo_{i}" for i in range(d)] + [f"c_{i} + h_{i} / len * r AS hi_{i}" for i in range(d)])
    return f"(SELECT k AS object_id, {sides} FROM (SELECT *, {length} AS len FROM (SELECT k, {raw}, {r} AS r FROM (SELECT {key} AS k FROM {base}))))"
