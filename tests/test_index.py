import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from relsky.operators import cells, index, traverse
from relsky.operators import probability as R
from relsky.operators import regions as G
from relsky.operators import skyline as S
from relsky.plans import queries as Q
from relsky.sources import fixtures, io
from relsky.streaming import pipes

SF = "/root/testdata/sf0.001"
Q2 = [50.0, 12.0]


def probs(df):
    return {r["object_id"]: r["prob"] for r in df.collect()}


def test_queries_read_the_open_leaves_only(spark, tmp_path):
    u = fixtures.user_days(spark, SF)
    io.save(u, str(tmp_path / "i"), leaf_rows=20)
    at = traverse.open_index(spark, str(tmp_path / "i"), 2, u.betas)
    want = probs(Q.mono(u, Q2, 0.2))
    assert want and probs(Q.mono_indexed(at, Q2, 0.2, wave=2)) == pytest.approx(want)
    setter, opened = traverse.setters_by_wave(at, Q2, True, 1)
    leaves = traverse.answer_leaves(at, setter, Q2, True)
    every = at.nodes.filter("level = 0").count()
    assert len(opened) == len(set(opened)) < every and leaves.count() < every
    read = traverse.read_leaves(at, leaves)
    plan = read._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "node_id" in plan.split("PartitionFilters: [")[1].split("]")[0]
    assert len(read.inputFiles()) == at.data.inputFiles().__len__() or read.select("node_id").distinct().count() == leaves.count()
    # pruning with what the waves found leaves the same objects as pruning with all shadows
    framed = G.with_query(read, 2, Q2)
    from relsky.operators import prune as P

    left = {r.object_id for r in P.survivors(framed, setter, 2, True).collect()}
    assert left == {r.object_id for r in Q.candidates(u, u, Q2, prune="spatial").collect()}


@pytest.mark.parametrize("how", ["zorder", "hilbert", "str"])
def test_leaves_and_parents_cover(spark, how):
    u = fixtures.user_days(spark, SF)
    data, nodes = index.build_index(u.objects, 2, leaf_rows=30, how=how)
    box = {(r.level, r.node_id): r for r in nodes.collect()}
    top = max(level for level, _ in box)
    for r in data.collect():
        for level in range(top + 1):
            n = box[level, r.node_id >> 3 * level]
            assert n.nlo_0 <= r.lo_0 and r.hi_0 <= n.nhi_0 and n.nlo_1 <= r.lo_1 and r.hi_1 <= n.nhi_1
    assert sum(n.n_objects for (level, _), n in box.items() if level == top) == u.objects.count()


def test_compaction_keeps_the_objects(spark, tmp_path):
    u = fixtures.parts(spark, SF)
    at = str(tmp_path / "a")
    io.save(Q.Uncertain(u.objects.filter("object_id % 3 > 0"), 2), at, leaf_rows=20)
    index.append_objects(spark, at, u.objects.filter("object_id % 3 = 0"), 2)
    index.compact(spark, at, str(tmp_path / "b"), 2, leaf_rows=50)
    back = spark.read.parquet(str(tmp_path / "b") + "/objects")
    assert {r[0] for r in back.select("object_id").collect()} == {r[0] for r in u.objects.select("object_id").collect()} and back.count() == u.objects.count()


def test_quantile_boxes_hold_their_mass(spark):
    rnd = random.Random(1)
    rows = [(1, 0, 0.0, 0.0, 1.0), (1, 1, 1.0, 1.0, 1.0)] + [(k, i, rnd.choice([rnd.random(), 0.5]), rnd.random(), rnd.random() + 0.01) for k in range(2, 30) for i in range(rnd.randint(1, 20))]
    s = spark.createDataFrame(rows, "object_id long, sample_id long, x_0 double, x_1 double, w double")
    got = G.core_box_quantile(s, 2, [0.0, 0.2, 0.5]).collect()
    assert len(got) == 29 * 3
    for r in got:
        mine = [x for x in rows if x[0] == r.object_id]
        held = sum(x[4] for x in mine if r.clo_0 <= x[2] <= r.chi_0 and r.clo_1 <= x[3] <= r.chi_1) / sum(x[4] for x in mine)
        assert held >= 1 - r.beta - 1e-6 and held == pytest.approx(r.mass)
    assert next(r for r in got if r.object_id == 1 and r.beta == 0.2).mass == 1.0


@pytest.mark.parametrize("kernel", ["joint", "quadrature"])
def test_blocks_of_positions_agree_with_pairs(spark, monkeypatch, kernel):
    u = fixtures.user_weeks(spark, SF)
    framed = G.with_query(u.objects, 2, Q2)
    want = {r.object_id: r.prob for r in Q.refine(framed, u, u, True, kernel, form="pairs", grid=2).collect()}
    monkeypatch.setattr(R, "BLOCK_POINTS", 300)
    assert {r.object_id: r.prob for r in Q.refine(framed, u, u, True, kernel, grid=2).collect()} == pytest.approx(want)
    monkeypatch.setattr(R, "MOST_BLOCKS", 1)
    assert R.position_probabilities(R.object_positions(R.query_points(framed, 2), u.samples, 2), u.samples, 2, True) is None


def test_a_million_positions(spark):
    n = 1_000_000
    x = F.col("id") % 1000 + 1.0
    points = spark.range(n).select(F.lit(0).cast("long").alias("query_id"), (F.col("id") % 1000).alias("object_id"), F.col("id").alias("us"), F.lit(0).cast("long").alias("qs"), F.lit(1.0).alias("w"), x.alias("x_0"), x.alias("x_1"), F.lit(0.0).alias("q_0"), F.lit(0.0).alias("q_1"))
    helpers = spark.createDataFrame([(10_000, 0, 100.0, 100.0, 0.5), (10_000, 1, 900.0, 900.0, 0.5)], "object_id long, sample_id long, x_0 double, x_1 double, w double")
    got = {r.object_id: r.prob for r in R.position_probabilities(points, helpers, 2, False).collect()}
    assert len(got) == 1000 and all(p == pytest.approx(1 - 0.5 * (100 <= 2 * (k + 1)) - 0.5 * (900 <= 2 * (k + 1))) for k, p in got.items())


def test_bands_merge_to_the_definition(spark):
    rng = np.random.default_rng(3)
    x = rng.integers(0, 40, (3000, 3)).astype(float)
    df = spark.createDataFrame([(i, *map(float, p)) for i, p in enumerate(x)], "id long, a double, b double, c double").repartition(7)
    for k, parts in ((1, "4"), (2, "40")):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        below = [int(((x <= p).all(axis=1) & (x < p).any(axis=1)).sum()) for p in x]
        assert {r.id for r in S.skyband(df, ["a", "b", "c"], k).collect()} == {i for i, n in enumerate(below) if n < k}
    spark.conf.set("spark.sql.shuffle.partitions", "4")


def test_bucketed_tables_join_without_exchange(spark, tmp_path):
    u = fixtures.user_weeks(spark, SF)
    io.save_bucketed(u.samples, "relsky_samples", str(tmp_path / "s"), 8)
    io.save_bucketed(u.objects, "relsky_objects", str(tmp_path / "o"), 8)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        joined = spark.table("relsky_samples").join(spark.table("relsky_objects"), "object_id")
        plan = joined._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and joined.count() == u.samples.count()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE relsky_samples")
        spark.sql("DROP TABLE relsky_objects")


def test_late_rows_are_counted_and_updates_kept(spark, tmp_path):
    src, schema = str(tmp_path / "in"), "user_id long, ts timestamp"

    def put(rows):
        spark.createDataFrame(rows, "user_id long, ts string").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(src)

    def run():
        s = spark.readStream.schema(schema).parquet(src).withWatermark("ts", "1 hour")
        counts = s.groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")
        return pipes.drain_counted(counts, str(tmp_path / "out"))

    put([(1, "2024-01-01 00:10:00"), (1, "2024-01-01 05:10:00")])
    rows, late = run()
    assert late == 0 and rows.count() == 1
    put([(1, "2024-01-01 00:20:00"), (1, "2024-01-01 09:10:00")])
    rows, late = run()
    assert late == 1 and {r.n for r in rows.collect()} == {1}
    counts = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(src).groupBy("user_id").agg(F.count("*").alias("n"))
    assert [tuple(r) for r in pipes.latest(counts, ["user_id"], str(tmp_path / "u")).collect()] == [(1, 4)]
    pipes.to_console(spark.readStream.schema(schema).parquet(src), str(tmp_path / "c"))


def test_stored_cells_are_found_by_another_process(spark, tmp_path):
    u = fixtures.user_weeks(spark, SF)
    cuts = cells.coarse_grid(u, 4, [(0.0, 480.0), (0.0, 24.0)])
    first = cells.CellStore(spark, str(tmp_path / "c"), u, None, cuts)
    key, lists = first.get(Q2)
    want = {r[0] for r in lists[1].select("object_id").collect()}
    second = cells.CellStore(spark, str(tmp_path / "c"), None, None, cuts)  # nothing to compute from
    again, lists = second.get(Q2)
    assert again == key and {r[0] for r in lists[1].select("object_id").collect()} == want
    shares = cells.quantile_grid(u, 4, 0.0)
    n = u.objects.count()
    below = u.objects.filter((F.col("lo_0") + F.col("hi_0")) / 2 <= shares[0][1]).count()
    assert abs(below - n / 2) <= 1


def test_small_leaves_share_tasks(spark):
    """A task for each leaf would be many more than the session has partitions."""
    u = fixtures.user_weeks(spark, "/root/testdata/sf0.001")
    data, _ = index.build_index(u.objects, 2, leaf_rows=2)
    assert data.rdd.getNumPartitions() <= 4 and data.select("node_id").distinct().count() > 4
