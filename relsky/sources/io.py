"""Building uncertain datasets from tables, and reading and writing them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relsky.plans.queries import Uncertain

BETAS = (0.0, 0.2, 0.4, 0.6, 0.8)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, fmt: str, path: str, schema=None, **options) -> DataFrame:
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write_any(df: DataFrame, fmt: str, path: str, mode: str = "errorifexists", partition_by=(), **options) -> None:
    df.write.format(fmt).options(**options).mode(mode).partitionBy(*partition_by).save(path)


def from_center(df: DataFrame, object_id: Column, centers: list[Column], radii: list[Column], extra=()) -> DataFrame:
    return df.select(
        object_id.cast("long").alias("object_id"),
        *((c.cast("double") - r).alias(f"lo_{i}") for i, (c, r) in enumerate(zip(centers, radii, strict=True))),
        *((c.cast("double") + r).alias(f"hi_{i}") for i, (c, r) in enumerate(zip(centers, radii, strict=True))), *extra,
    )


def from_bounds(df: DataFrame, object_id: Column, lows: list[Column], highs: list[Column]) -> DataFrame:
    return df.select(object_id.cast("long").alias("object_id"), *(c.cast("double").alias(f"lo_{i}") for i, c in enumerate(lows)), *(c.cast("double").alias(f"hi_{i}") for i, c in enumerate(highs)))


def from_arrays(df: DataFrame, object_id: Column, low: Column, high: Column, d: int) -> DataFrame:
    return from_bounds(df, object_id, [F.element_at(low, i + 1) for i in range(d)], [F.element_at(high, i + 1) for i in range(d)])


def to_arrays(objects: DataFrame, d: int) -> DataFrame:
    return objects.select("object_id", F.array(*(f"lo_{i}" for i in range(d))).alias("lo"), F.array(*(f"hi_{i}" for i in range(d))).alias("hi"))


def samples_of(df: DataFrame, object_id: Column, sample_id: Column, dims: list[Column], weight: Column | None = None) -> DataFrame:
    """Sample rows; weights are normalised per object, equal if none are given."""
    rows = df.select(object_id.cast("long").alias("object_id"), sample_id.cast("long").alias("sample_id"), *(c.cast("double").alias(f"x_{i}") for i, c in enumerate(dims)), (F.lit(1.0) if weight is None else weight.cast("double")).alias("raw"))
    total = F.sum("raw").over(Window.partitionBy("object_id"))
    return rows.filter("object_id is not null").withColumn("w", F.col("raw") / total).drop("raw")


def boxes_of(samples: DataFrame, d: int) -> DataFrame:
    return samples.groupBy("object_id").agg(*(F.min(f"x_{i}").alias(f"lo_{i}") for i in range(d)), *(F.max(f"x_{i}").alias(f"hi_{i}") for i in range(d)), F.count("*").alias("n_samples"))


def from_samples(samples: DataFrame, d: int, betas=BETAS) -> Uncertain:
    from relsky.operators.regions import core_box_samples

    objects = boxes_of(samples, d)
    return Uncertain(objects, d, samples, core_box_samples(objects, samples, d, betas), tuple(betas), True)


def from_boxes(objects: DataFrame, d: int, betas=BETAS) -> Uncertain:
    from relsky.operators.regions import core_box_scaled

    return Uncertain(objects, d, None, core_box_scaled(objects, d, betas), tuple(betas))


def nested(samples: DataFrame, d: int) -> DataFrame:
    item = F.struct("sample_id", F.array(*(f"x_{i}" for i in range(d))).alias("x"), "w")
    return samples.groupBy("object_id").agg(F.sort_array(F.collect_list(item)).alias("samples"))


def validate(u: Uncertain) -> DataFrame:
    """One row of counts of broken rows; all zero for a sound dataset."""
    d, o = u.d, u.objects
    sides = [f"{p}_{i}" for p in ("lo", "hi") for i in range(d)]
    counts = o.agg(
        F.count("*").alias("objects"), F.count_if(sum((F.col(c).isNull().cast("int") for c in sides), F.lit(0)) > 0).alias("null_sides"),
        F.count_if(sum((F.isnan(c).cast("int") for c in sides), F.lit(0)) > 0).alias("nan_sides"),
        F.count_if(sum(((F.col(f"lo_{i}") > F.col(f"hi_{i}")).cast("int") for i in range(d)), F.lit(0)) > 0).alias("inverted"),
        (F.count("*") - F.countDistinct("object_id")).alias("repeated_ids"),
    )
    if u.samples is None:
        return counts
    box = o.select("object_id", *sides)
    s = u.samples.join(box, "object_id")
    out = sum(((~F.col(f"x_{i}").between(F.col(f"lo_{i}"), F.col(f"hi_{i}"))).cast("int") for i in range(d)), F.lit(0)) > 0
    weights = u.samples.groupBy("object_id").agg(F.sum("w").alias("t")).agg(F.count_if(F.abs(F.col("t") - 1) > 1e-6).alias("weights_off"))
    return counts.crossJoin(s.agg(F.count_if(out).alias("outside_box"), F.count_if(F.col("w") <= 0).alias("weights_not_positive"))).crossJoin(weights)


def save(u: Uncertain, path: str, leaf_rows: int = 100_000, how: str = "zorder") -> None:
    """Boxes clustered by leaf of an index, samples by object; written as Parquet. The nodes come from the boxes as they are written."""
    from relsky.operators.index import leaf_tiles, node_table, upper_levels

    spark = u.objects.sparkSession
    data, width = leaf_tiles(u.objects, u.d, leaf_rows, how=how)
    data.write.partitionBy("node_id").parquet(f"{path}/objects")
    boxes = spark.read.schema(data.schema).parquet(f"{path}/objects")
    upper_levels(node_table(boxes, u.d), u.d, width).write.parquet(f"{path}/nodes")
    if u.samples is not None:
        u.samples.repartition("object_id").sortWithinPartitions("object_id").write.parquet(f"{path}/samples")
    if u.core is not None:
        u.core.write.partitionBy("beta").parquet(f"{path}/core")


def save_bucketed(df: DataFrame, table: str, path: str, buckets: int = 64) -> None:
    """A table in buckets of object_id, sorted within: joins of two such tables on it need no exchange."""
    df.write.bucketBy(buckets, "object_id").sortBy("object_id").option("path", path).mode("overwrite").saveAsTable(table)
