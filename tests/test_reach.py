import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from relsky import catalogue_experiments as E
from relsky.functions import exprs as X
from relsky.operators import index, skyline
from relsky.operators import probability as R
from relsky.operators import reach as H
from relsky.operators.regions import with_query
from relsky.plans import queries as Q
from relsky.plans import workloads as W
from relsky.sources import fixtures, io

SF = "/root/testdata/sf0.001"


def dataset(spark, objects: dict[int, list]):
    rows = [(k, i, float(x), float(y), 1.0 / len(v)) for k, v in objects.items() for i, (x, y) in enumerate(v)]
    return io.from_samples(spark.createDataFrame(rows, "object_id long, sample_id long, x_0 double, x_1 double, w double"), 2)


def probs(df):
    return {r["object_id"]: r["prob"] for r in df.collect()}


@pytest.mark.parametrize("d", [1, 2, 3])
@pytest.mark.parametrize("ties", ["weak", "strict"])
def test_histogram_never_counts_more_than_there_is(spark, d, ties):
    rng = np.random.default_rng(d)
    p, w = rng.integers(0, 60, (800, d)) / 6.0, rng.random(800)
    rows = [(0, i, *map(float, x), float(y)) for i, (x, y) in enumerate(zip(p, w, strict=True))]
    s = spark.createDataFrame(rows, "object_id long, sample_id long, " + ", ".join(f"x_{i} double" for i in range(d)) + ", w double")
    spot = np.full((1, d), 10 / 3)
    grid = H.histograms(s, spot, d)[0]
    x = rng.integers(0, 60, (300, d)) / 6.0
    reach = np.abs(spot - x)
    gap = np.abs(p[None, :, :] - x[:, None, :])
    hit = (gap <= reach[:, None, :]).all(axis=2)
    if ties == "strict":
        hit &= (gap < reach[:, None, :]).any(axis=2)
    least = grid.least(x, reach, ties)
    assert (least <= hit @ w + 1e-9).all() and (least > 0).any()


def test_rectangles_are_counted_as_samples_are_tested():
    rng = np.random.default_rng(2)
    for n in (1, 2, 5, 64, 700):
        p, w = rng.integers(0, 90, (n, 2)) / 60.0, rng.random(n)
        x, q = rng.integers(0, 90, (200, 2)) / 60.0, np.array([0.7, 1 / 3])
        reach = np.abs(q - x)
        hit = (np.abs(p[None, :, :] - x[:, None, :]) <= reach[:, None, :]).all(axis=2)
        np.testing.assert_allclose(H.Counter2d(p, w).weights(x, reach), hit @ w, atol=1e-12)
        assert H.below(H.stairs(x, np.tile(q, (200, 1))), p)[hit.any(axis=0)].all()


@pytest.mark.parametrize("ties", ["weak", "strict"])
def test_bounds_lose_no_answer(spark, monkeypatch, ties):
    """Many blocks of positions would be needed; what the bounds leave needs few, and no pairs."""
    rnd = random.Random(5)
    make = lambda n: {k: [(c[0] + rnd.randint(0, 4), c[1] + rnd.randint(0, 4)) for _ in range(rnd.randint(1, 6))] for k in range(n) for c in [(rnd.randint(-40, 40), rnd.randint(-40, 40))]}
    u, b, q = dataset(spark, make(300)), dataset(spark, make(250)), [1.0, 0.0]
    want = [probs(Q.refine(Q.candidates(x, y, q, prune="none", own=x is y), x, y, x is y, ties=ties, form="pairs")) for x, y in ((u, u), (u, b))]
    monkeypatch.setattr(R, "BLOCK_POINTS", 300)
    monkeypatch.setattr(R, "MOST_BLOCKS", 1)
    monkeypatch.setattr(R, "LARGE", 3)
    monkeypatch.setattr(R, "helper_pairs", None)
    for alpha in (0.05, 0.4):
        exact = [{k: p for k, p in x.items() if p >= alpha - 1e-12} for x in want]
        assert exact[0] and exact[1]
        assert probs(Q.mono(u, q, alpha, prune="none", ties=ties)) == pytest.approx(exact[0])
        assert probs(Q.bi(u, b, q, alpha, prune="none", ties=ties, early_stop=True)) == pytest.approx(exact[1])


def test_query_boxes_and_many_queries_have_spots(spark):
    box = ([1.0, 2.0], [3.0, 6.0])
    assert sorted(map(tuple, H.spots_of(box, 2, 2))) == [(1.5, 3.0), (1.5, 5.0), (2.5, 3.0), (2.5, 5.0)]
    many = spark.createDataFrame([(i, float(i), 0.0) for i in range(40)], "query_id long, q_0 double, q_1 double")
    assert H.spots_of(many, 2) is None and len(H.spots_of(many.limit(3), 2)) == 3


@pytest.mark.parametrize("first", [5, 2_000])
def test_scan_by_blocks_agrees_with_pairs(spark, monkeypatch, first):
    u = fixtures.user_weeks(spark, SF)
    monkeypatch.setattr(R, "SCAN_FIRST", first)
    want = probs(Q.refine(Q.candidates(u, u, [0.0, 0.0], prune="none"), u, u, True, form="pairs"))
    assert probs(Q.linear_scan(u, None, [0.0, 0.0], 0.05)) == pytest.approx({k: p for k, p in want.items() if p >= 0.05})


def test_baselines_have_no_bound_of_their_own():
    from inspect import signature

    for f, name in ((Q.linear_scan, "limit"), (Q.naive_bi, "most"), (index.best_first, "most")):
        assert signature(f).parameters[name].default is None


def test_equal_corners_are_one_row_and_all_kept(spark):
    o = spark.createDataFrame([(k, 1.0, 1.0, 2.0, 2.0, 7) for k in range(50)] + [(50, 8.0, 8.0, 9.0, 9.0, 8)], "object_id long, lo_0 double, lo_1 double, hi_0 double, hi_1 double, node_id long")
    assert index.best_first(o, 2, [0.0, 0.0], most=2) == ([7], set(range(50)))


def test_counts_take_the_reach_as_it_is_defined(spark):
    """One helper begins where the reach of the other object ends, at a third: rounded to six places the reach falls short."""
    third = 1 / 3
    u = dataset(spark, {1: [(third / 2, third / 2)], 2: [(third, third)]})
    framed = Q.candidates(u, u, [0.0, 0.0], prune="none").filter("object_id = 1")
    assert R.helper_pairs(framed, u.objects, 2, True).count() == 1
    assert R.helper_pairs(framed, u.objects, 2, True, places=6).count() == 0
    assert W.tests_counted(u, [0.0, 0.0]).first().refining == 0


@pytest.mark.parametrize("name", ["cell_lookup", "synth_source", "synth_stream"])
def test_queries_read_a_table(spark, name):
    table = {"synth_source": "part"}.get(name, "events")
    found = E.QUERIES[name](spark, SF)
    assert found.count() == io.load(spark, SF, table).count() and not found.filter(F.col(found.columns[-1]).isNull()).count()


def counted(spark, name: str, times: int = 1):
    """Samples of a few objects, and how many rows of their table have been read."""
    read = spark.sparkContext.accumulator(0)

    def run(batches):
        for b in batches:
            read.add(b.num_rows)
            yield b

    rnd = random.Random(name)
    rows = [(k, i, float(rnd.randint(0, 30)), float(rnd.randint(0, 30)), 1.0) for k in range(40) for i in range(3)]
    table = spark.createDataFrame(rows, "k long, i long, x double, y double, w double")
    table = table.mapInArrow(run, table.schema)
    return io.from_samples(io.samples_of(table, F.col("k"), F.col("i"), [F.col("x"), F.col("y")]), 2), read, len(rows)


def test_a_query_reads_its_samples_once(spark):
    u, read, n = counted(spark, "mono")
    assert probs(Q.mono(u, [15.0, 15.0], 0.3)) and read.value == n
    (a, of_a, n), (b, of_b, m) = counted(spark, "a"), counted(spark, "b")
    assert Q.bi(a, b, [15.0, 15.0], 0.05).collect() is not None and (of_a.value, of_b.value) == (n, m)


@pytest.mark.parametrize("q", [[0.0, 0.0], [2.0, -1.0]])
def test_whole_boxes_lose_no_answer(spark, q):
    rng = random.Random(3)
    u = dataset(spark, {k: [(x + rng.random(), y + rng.random()) for _ in range(3)] for k in range(120) for x, y in [(rng.uniform(-9, 9), rng.uniform(-9, 9))]})
    left, spots = Q.candidates(u, u, q, prune="none"), H.spots_of(q, 2)
    want = probs(Q.refine(left, u, u, True, form="pairs"))
    for alpha in (1e-3, 0.3):
        kept = {r.object_id for r in H.hopeful_objects(left, H.histograms(u.samples, spots, 2), 2, True, alpha, spots).collect()}
        assert {k for k, p in want.items() if p >= alpha} <= kept and len(kept) < 120


def test_bands_by_blocks_are_those_of_one_pass(monkeypatch):
    points = np.random.default_rng(4).integers(0, 40, (500, 3)).astype(float)
    for k in (1, 2, 3):
        less = ((points[:, None, :] <= points[None, :, :]).all(axis=2) & (points[:, None, :] < points[None, :, :]).any(axis=2)).sum(axis=0)
        for size in (7, 1024):
            monkeypatch.setattr(skyline, "BAND_BLOCK", size)
            assert skyline.band_rows(points, k).tolist() == np.flatnonzero(less < k).tolist()


@pytest.mark.parametrize("own", [True, False])
def test_parts_of_a_query_box_are_made_in_the_task(spark, own):
    """One row a sample goes to the bounds, whatever the number of the box's parts; the answers are those of pairs."""
    rng = random.Random(8)
    u = dataset(spark, {k: [(x + rng.random(), y + rng.random()) for _ in range(3)] for k in range(60) for x, y in [(rng.uniform(-9, 9), rng.uniform(-9, 9))]})
    box = ([-1.0, 0.5], [1.0, 2.0])
    left, spots = Q.candidates(u, u, box, prune="none", own=own), H.spots_of(box, 2, 3)
    want = probs(Q.refine(left, u, u, own, q_samples=3, form="pairs"))
    some = probs(Q.refine(left, u, u, own, q_samples=3, alpha=0.02, q=box))
    assert {k: p for k, p in some.items() if p >= 0.02} == pytest.approx({k: p for k, p in want.items() if p >= 0.02})
    points = R.object_positions(left, u.samples, 2)
    assert points.count() == u.samples.count()
    found = H.hopeful(points, H.histograms(u.samples, spots, 2), u.objects, 2, own, "weak", 1e-9, spots, 3)
    assert {r.n for r in found.collect()} == {27} and found.filter("qs > 8").isEmpty()


@pytest.mark.parametrize("name", ["mono_pc", "compare_answers", "centre_contrast", "docs_mono"])
def test_queries_read_their_table_once(spark, monkeypatch, name):
    """One scan in the plans of what is written; all else reads the samples as written."""
    from relsky.sources import io as I

    read, load = spark.sparkContext.accumulator(0), I.load

    def counting(session, sf_dir, table):
        df = load(session, sf_dir, table)

        def run(batches):
            for b in batches:
                read.add(b.num_rows)
                yield b

        return df.mapInArrow(run, df.schema)

    monkeypatch.setattr(I, "load", counting)
    E.QUERIES[name](spark, SF).collect()
    assert read.value == load(spark, SF, "documents" if name == "docs_mono" else "events").count()


@pytest.mark.parametrize("d, own, size", [(1, True, 1 << 20), (2, True, 1 << 20), (2, True, 15), (2, False, 15), (3, True, 1 << 20)])
def test_sums_are_those_of_the_pairs(spark, monkeypatch, d, own, size):
    """Repeated and missing ids, missing and endless sides, ends that touch: whatever the blocks, what is summed is what the pairs have."""
    rng = random.Random(d)
    low = [[rng.randint(-9, 9) / 3 for _ in range(d)] for _ in range(90)]
    high = [[x + rng.randint(0, 4) / 3 for x in p] for p in low]
    high[3][0], high[4][d - 1], low[5][0], low[6][0], high[7][0] = float("nan"), float("inf"), None, float("-inf"), low[7][0] - 1.0
    sides = [f"{p}_{i}" for p in ("lo", "hi") for i in range(d)]
    rows = [(None if k == 8 else k % 80, *a, *b, k % 5 + 1) for k, (a, b) in enumerate(zip(low, high, strict=True))]
    o = spark.createDataFrame(rows, ", ".join(["object_id long", *(f"{c} double" for c in sides), "n long"]))
    many = spark.createDataFrame([(k, *([float(k)] * d)) for k in range(2)], "query_id long, " + ", ".join(f"q_{i} double" for i in range(d)))
    framed = with_query(o, d, many)
    r = R.reach_boxes(framed, d).withColumns({f"{s}_{i}": F.round(f"{s}_{i}", 6) for s in ("rlo", "rhi") for i in range(d)}).select("query_id", "object_id", *(f"{s}_{i}" for s in ("rlo", "rhi") for i in range(d)))
    meet = X.overlaps(X.dims("plo", d), X.dims("phi", d), X.dims("rlo", d), X.dims("rhi", d))
    p = o.select(F.col("object_id").alias("p_id"), "n", *(F.col(c).alias(f"p{c}") for c in sides))
    pairs = r.join(p, meet & (F.col("p_id") != F.col("object_id")) if own else meet)
    monkeypatch.setattr(R, "BLOCK_BOXES", size)
    monkeypatch.setattr(R, "BLOCK_REACHES", min(size, 7))
    order = lambda df: sorted(map(tuple, df.collect()), key=str)
    for cell, what in ((None, F.lit(1)), (2.0, F.col("n"))) if d < 3 else ((None, F.col("n")),):
        want = pairs.groupBy("query_id", "object_id").agg(F.sum(what).cast("long").alias("helpers"))
        found = R.helper_pairs(framed, o, d, own, cell=cell, places=6, summed=what)
        assert found.dtypes == want.dtypes and order(found) == order(want) and want.count() > 100


@pytest.mark.parametrize("name", ["helpers_count", "tests_counted"])
def test_counts_read_their_table_once(spark, monkeypatch, name):
    test_queries_read_their_table_once(spark, monkeypatch, name)


@pytest.mark.parametrize("name", ["helpers_count", "tests_counted"])
def test_counts_make_no_pairs(spark, monkeypatch, name):
    """One place for 40,000 objects, so that each is in the reach of all others: 1.6 billion pairs, which nothing lists."""
    n = 40_000
    e = spark.range(n).select(F.col("id").alias("event_id"), F.col("id").alias("user_id"), F.lit("2024-01-02 00:00:00").cast("timestamp").alias("ts"), F.lit(0.0).alias("value"))
    monkeypatch.setattr(io, "load", lambda session, sf_dir, table: e)
    monkeypatch.setattr(X, "overlaps", None)  # what pairs are joined on
    found = E.QUERIES[name](spark, SF)
    if name == "helpers_count":
        assert found.count() == n and found.filter(F.col("helpers") != n - 1).isEmpty()
    else:
        assert tuple(found.first()) == (0, n * (n - 1), n * (n - 1))
