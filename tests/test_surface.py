import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from relsky.functions import exprs as X
from relsky.functions import sqlface
from relsky.operators import cells, index
from relsky.plans import queries as Q
from relsky.plans import workloads
from relsky.sources import datagen, fixtures, io, synth
from relsky.streaming import pipes

SF = "/root/testdata/sf0.001"


def test_hilbert_steps_are_neighbours():
    n = 16
    x, y = (a.ravel().astype(np.int64) for a in np.meshgrid(np.arange(n), np.arange(n)))
    key = sqlface.hilbert(x, y, 4)
    assert sorted(key.tolist()) == list(range(n * n))
    order = np.argsort(key)
    assert (np.abs(np.diff(x[order])) + np.abs(np.diff(y[order])) == 1).all()


def test_margins(spark):
    xs = spark.createDataFrame([(i / 20.0,) for i in range(-5, 26)], "x double")
    lo, hi = F.lit(0.0), F.lit(1.0)
    rows = xs.select("x", X.normal_cdf(F.col("x"), lo, hi).alias("n"), X.histogram_cdf([1, 0, 3])(F.col("x"), lo, hi).alias("h"), X.erf(F.col("x")).alias("e")).collect()
    for r in rows:
        t = min(1.0, max(0.0, r["x"]))
        assert abs(r["e"] - math.erf(r["x"])) < 2e-7
        assert abs(r["n"] - (math.erf((2 * t - 1) * 2 / math.sqrt(2)) / math.erf(2 / math.sqrt(2)) + 1) / 2) < 1e-6
        assert abs(r["h"] - (t * 0.75 if t < 1 / 3 else 0.25 if t < 2 / 3 else 0.25 + (t - 2 / 3) * 2.25)) < 1e-9


def test_straightforward_baseline_agrees(spark):
    a, b = fixtures.user_weeks(spark, SF, 0), fixtures.user_weeks(spark, SF, 1)
    slow = {(r["object_id"], round(r["prob"], 9)) for r in Q.naive_bi(a, b, [0.0, 0.0], 0.05).collect()}
    fast = {(r["object_id"], round(r["prob"], 9)) for r in Q.bi(a, b, [0.0, 0.0], 0.05).collect()}
    assert slow == fast and slow
    with pytest.raises(ValueError):
        Q.naive_bi(a, b, [0.0, 0.0], 0.05, most=3)


def test_split_cells_cover_and_never_gain(spark):
    u = fixtures.user_weeks(spark, SF)
    one = spark.createDataFrame([(0, 0.0, 0.0, 480.0, 24.0)], "query_id long, qlo_0 double, qlo_1 double, qhi_0 double, qhi_1 double")
    whole = cells.refine_grid(u, None, one, 0, depth=0).collect()
    parts = cells.refine_grid(u, None, one, 5, depth=2).collect()
    area = sum((r["qhi_0"] - r["qlo_0"]) * (r["qhi_1"] - r["qlo_1"]) for r in parts)
    assert len(whole) == 1 and len(parts) > 4 and abs(area - 480 * 24) < 1e-6
    assert max(r["survivors"] for r in parts) <= whole[0]["survivors"]
    assert all(r["survivors"] <= 5 or r["level"] == 2 for r in parts)


def test_best_first_opens_no_more_than_needed(spark):
    tiled = index.grid_tiles(fixtures.user_days(spark, SF).objects, 2, [0.0, 0.0], [25.0, 4.0])
    opened, kept = index.best_first(tiled, 2, [50.0, 12.0])
    assert len(set(opened)) == len(opened) and kept
    with pytest.raises(ValueError):
        index.best_first(tiled, 2, [50.0, 12.0], most=3)


def test_appended_objects_are_read(spark, tmp_path):
    u = fixtures.parts(spark, SF)
    first, second = u.objects.filter("object_id % 2 = 0"), u.objects.filter("object_id % 2 = 1")
    at = str(tmp_path / "index")
    io.save(Q.Uncertain(first, 2), at)
    before = {r[0] for r in spark.read.parquet(f"{at}/nodes").filter("level = 0").select("node_id").collect()}
    index.append_objects(spark, at, second, 2)
    data, nodes = spark.read.parquet(f"{at}/objects"), spark.read.parquet(f"{at}/nodes").filter("level = 0")
    assert data.count() == u.objects.count() and data.select("object_id").distinct().count() == u.objects.count()
    assert {r[0] for r in data.select("node_id").distinct().collect()} == {r[0] for r in nodes.select("node_id").collect()} > before


def test_synth_source_equals_plan(spark):
    synth.register(spark)
    base = spark.range(40)
    for family in datagen.FAMILIES:
        mine = spark.read.format("relsky_synth").option("family", family).option("n", 40).option("d", 2).load().orderBy("object_id").collect()
        plan = datagen.objects(base, F.col("id"), family, 2).orderBy("object_id").collect()
        np.testing.assert_allclose(np.array(mine, dtype=float), np.array(plan, dtype=float), rtol=1e-12, atol=1e-9)
    assert spark.read.format("relsky_synth").option("n", 0).load().count() == 0


def test_sql_functions(spark):
    sqlface.register(spark)
    row = spark.sql("SELECT relsky_dominates(array(1D, 2D), array(1D, 2D)), relsky_dominates_strict(array(1D, 2D), array(1D, 2D)), relsky_near(array(3D), array(9D), array(5D))").first()
    assert tuple(row) == (True, False, True)
    u = fixtures.user_weeks(spark, SF)
    rows = u.samples.select("object_id", "w", F.array("x_0", "x_1").alias("x"))
    found = spark.sql("SELECT * FROM relsky_mono(TABLE({rows}) WITH SINGLE PARTITION, array(0D, 0D), 0.1D)", rows=rows).collect()
    want = Q.mono(u, [0.0, 0.0], 0.1).collect()
    assert {(r["object_id"], round(r["prob"], 9)) for r in found} == {(r["object_id"], round(r["prob"], 9)) for r in want}


def test_streams_go_on_where_they_ended(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, value double"
    src, at = str(tmp_path / "in"), str(tmp_path / "out")

    def put(rows):
        spark.createDataFrame(rows, "event_id long, ts string, user_id long, value double").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(src)

    def last():
        rows = pipes.drain(pipes.last_readings(spark.readStream.schema(schema).parquet(src), 2), at)
        return {(r["user_id"], r["seen"], tuple(r["last_values"])) for r in rows.collect()}

    put([(1, "2024-01-01 00:00:00", 1, 1.0), (2, "2024-01-01 02:00:00", 1, 2.0), (3, "2024-01-01 01:00:00", 2, 9.0)])
    first = last()
    assert first == {(1, 2, (1.0, 2.0)), (2, 1, (9.0,))}
    assert last() == first  # nothing new: nothing written
    put([(4, "2024-01-01 01:00:00", 1, 1.5)])  # late within the watermark
    assert last() == first | {(1, 3, (1.5, 2.0))}


def test_query_points_are_the_same_twice(spark):
    u = fixtures.user_weeks(spark, SF)
    assert sorted(workloads.query_points(u.objects, 2, 10).collect()) == sorted(workloads.query_points(u.objects, 2, 10).collect())
