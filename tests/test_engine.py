import random
from itertools import product

import numpy as np
import pytest
from pyspark.sql import functions as F

from relsky.operators import cells, index
from relsky.operators import prune as P
from relsky.operators import regions as G
from relsky.operators import skyline as S
from relsky.plans import queries as Q
from relsky.plans import workloads
from relsky.sources import datagen, fixtures, io

SF = "/root/testdata/sf0.001"


def dataset(spark, objects: dict[int, list]):
    rows = [(k, i, float(x), float(y), 1.0 / len(v)) for k, v in objects.items() for i, (x, y) in enumerate(v)]
    return io.from_samples(spark.createDataFrame(rows, "object_id long, sample_id long, x_0 double, x_1 double, w double"), 2)


def probs(df):
    return {r["object_id"]: r["prob"] for r in df.collect()}


def brute(a, b, q, ties="weak"):
    """Probabilities by definition, from dicts of samples; b None for one dataset."""
    out = {}
    for k, us in a.items():
        total = 0.0
        for u in us:
            keep = 1.0
            for j, ps in (b or a).items():
                if b is None and j == k:
                    continue
                hit = 0
                for p in ps:
                    x, y = [abs(p[i] - u[i]) for i in range(2)], [abs(q[i] - u[i]) for i in range(2)]
                    ok = all(m <= n for m, n in zip(x, y, strict=True))
                    hit += ok and (ties == "weak" or any(m < n for m, n in zip(x, y, strict=True)))
                keep *= 1 - hit / len(ps)
            total += keep
        out[k] = total / len(us)
    return out


FIVE = {1: [(2, 2), (3, 3)], 2: [(5, 5), (6, 7)], 3: [(1, 8), (2, 9)], 4: [(-2, 3), (-3, 4)], 5: [(4, 1), (-1, 6)]}


def test_five_sensors(spark):
    rows = [(1, 2, 4), (2, 4, 2), (3, 7, 3), (4, 5, 5), (5, 3, 7), (9, 5.5, 3.5)]
    df = spark.createDataFrame([(k, float(x), float(y)) for k, x, y in rows], "k long, x double, y double")
    ids = lambda d: {r[0] for r in d.collect()}
    sensors = df.filter("k < 9")
    assert ids(S.static_skyline(sensors, ["x", "y"])) == {1, 2}
    assert ids(S.dynamic_skyline(df.filter("k <> 2"), ["x", "y"], [4.0, 2.0])) == {3, 4, 9}
    assert ids(Q.reverse_skyline(sensors, "k", ["x", "y"], [5.5, 3.5])) == {1, 2, 3, 4}


@pytest.mark.parametrize("prune", ["none", "spatial", "probabilistic"])
def test_hand_probabilities(spark, prune):
    found = probs(Q.mono(dataset(spark, FIVE), [0.0, 0.0], 1e-9, prune=prune))
    assert found == pytest.approx({1: 0.375, 3: 0.25, 4: 0.5, 5: 0.5})


def test_two_datasets_and_ties(spark):
    a = dataset(spark, {1: [(3, 3), (6, 6)], 2: [(1, 1), (1, 2)]})
    assert probs(Q.bi(a, dataset(spark, FIVE), [0.0, 0.0], 1e-9)) == pytest.approx({2: 0.5})
    tie = dataset(spark, {1: [(2, 2)], 2: [(4, 4)]})
    assert 1 not in probs(Q.mono(tie, [0.0, 0.0], 1e-9, ties="weak"))
    assert probs(Q.mono(tie, [0.0, 0.0], 1e-9, prune="none", ties="strict"))[1] == 1.0


def test_self_shadow_straddler_and_second_layer(spark):
    alone = dataset(spark, {1: [(10, 10), (11, 11)]})
    assert probs(Q.mono(alone, [0.0, 0.0], 1.0, prune="spatial")) == {1: 1.0}
    straddler = dataset(spark, {1: [(-1, 2), (1, 3)], 2: [(50, 60), (51, 61)]})
    assert 1 in {r["object_id"] for r in Q.candidates(straddler, straddler, [0.0, 0.0], prune="spatial").collect()}
    reach = G.reach_boxes(G.with_query(straddler.objects.filter("object_id = 1"), 2, [0.0, 0.0]), 2).first()
    assert (reach.rlo_0, reach.rhi_0, reach.rlo_1, reach.rhi_1) == (-2.0, 2.0, 0.0, 6.0)
    pair = dataset(spark, {1: [(10, 10), (11, 11)], 2: [(10.5, 10.5), (12, 12)]})
    assert {r["object_id"] for r in Q.candidates(pair, pair, [0.0, 0.0], prune="spatial").collect()} == set()


@pytest.mark.parametrize("seed", range(3))
def test_random_data_against_definition(spark, seed):
    rnd = random.Random(seed)
    make = lambda n: {k: [(c[0] + rnd.randint(-2, 2), c[1] + rnd.randint(-2, 2)) for _ in range(rnd.randint(1, 4))] for k in range(n) for c in [(rnd.randint(-12, 12), rnd.randint(-12, 12))]}
    a, b, q = make(25), make(20), (1.0, 0.0)
    want = brute(a, None, q)
    u = dataset(spark, a)
    for prune in ("spatial", "probabilistic"):
        for alpha in (0.2, 1.0):
            exact = {k: p for k, p in want.items() if p >= alpha - 1e-12}
            assert probs(Q.mono(u, list(q), alpha, prune=prune)) == pytest.approx(exact)
    other = brute(a, b, q)
    assert probs(Q.bi(u, dataset(spark, b), list(q), 0.3)) == pytest.approx({k: p for k, p in other.items() if p >= 0.3 - 1e-12})
    pairs = Q.refine(G.with_query(u.objects, 2, list(q)), u, u, True, form="pairs")
    assert {r.object_id: r.prob for r in pairs.collect()} == pytest.approx(want)
    scan = probs(Q.linear_scan(u, None, list(q), 1e-9))
    assert scan == pytest.approx({k: p for k, p in want.items() if p > 1e-9})


def test_skyband_counts_dominators():
    rng = np.random.default_rng(1)
    for k in (1, 2, 3):
        x = rng.integers(0, 12, (80, 3)).astype(float)
        below = [sum(bool((y <= p).all() and (y < p).any()) for y in x) for p in x]
        assert S.band_rows(x, k).tolist() == [i for i, n in enumerate(below) if n < k]


def test_pruned_objects_are_below_beta_and_boxes_nest(spark):
    u = fixtures.user_weeks(spark, SF)
    box = {(r.object_id, r.beta): r for r in u.core.collect()}
    for (k, b), r in box.items():
        wider = box[k, 0.0]
        assert r.clo_0 >= wider.clo_0 and r.chi_1 <= wider.chi_1 and r.mass >= 1 - b - 1e-6
    q = [0.0, 0.0]
    left = {r.object_id for r in Q.candidates(u, u, q, alpha=0.7, prune="probabilistic").collect()}
    scan = probs(Q.linear_scan(u, None, q, 0.7, force=True))
    assert set(scan) <= left


def test_capped_setters_only_prune_less(spark):
    u = fixtures.user_days(spark, SF)
    framed = G.with_query(u.objects, 2, [0.0, 0.0])
    full = {r.object_id for r in P.survivors(framed, P.setters(framed, 2, True), 2, True).collect()}
    few = {r.object_id for r in P.survivors(framed, P.setters(framed, 2, True, most=2), 2, True).collect()}
    assert full <= few


def test_cells_give_the_same_answers(spark, tmp_path):
    u = fixtures.user_weeks(spark, SF)
    store = cells.CellStore(spark, str(tmp_path / "cells"), u, None, cells.coarse_grid(u, 4, [(0.0, 480.0), (0.0, 24.0)]))
    for q in ([100.0, 20.0], [120.0, 6.0], [0.0, 0.0]):
        key, stored = store.get(q)
        assert probs(cells.query_cells(u, None, stored, key, q, 0.1)) == pytest.approx(probs(Q.mono(u, q, 0.1)))


def test_index_nodes_cover_their_objects(spark):
    u = fixtures.user_days(spark, SF)
    data, nodes = index.build_index(u.objects, 2, leaf_rows=100)
    assert data.count() == u.objects.count()
    leaf = {r.node_id: r for r in nodes.filter("level = 0").collect()}
    assert all(leaf[r.node_id].nlo_0 <= r.lo_0 and r.hi_1 <= leaf[r.node_id].nhi_1 for r in data.collect())
    assert sum(r.n_objects for r in leaf.values()) == data.count()


def test_generated_families_and_samples(spark):
    base = spark.range(1, 301)
    for family in datagen.FAMILIES:
        o = datagen.objects(base, F.col("id"), family, 3, rmax=5.0)
        assert o.filter(" or ".join(f"lo_{i} > hi_{i}" for i in range(3))).count() == 0
        s = datagen.draw_samples(o, 3, 5)
        assert s.join(o, "object_id").filter(" or ".join(f"x_{i} not between lo_{i} and hi_{i}" for i in range(3))).count() == 0


def test_bad_arguments(spark):
    u = dataset(spark, FIVE)
    for alpha in (0, 1.5):
        with pytest.raises(ValueError):
            Q.mono(u, [0.0, 0.0], alpha)
    with pytest.raises(ValueError):
        Q.mono(u, [0.0], 0.5)
    with pytest.raises(ValueError):
        Q.linear_scan(u, None, [0.0, 0.0], 0.5, limit=3)


def test_plan_prunes_by_hash_join_and_reads_few_columns(spark):
    u = fixtures.parts(spark, SF)
    plan = Q.candidates(u, u, [950.0, 25.0], prune="spatial")._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "LeftAnti" in plan and "CartesianProduct" not in plan
    assert "p_comment" not in plan


def test_measures(spark):
    r = workloads.measures(fixtures.user_weeks(spark, SF), [0.0, 0.0], 0.3).first()
    assert r.objects >= r.survivors >= r.answers and r.false_alarms == r.survivors - r.answers


def test_quadrature_agrees_with_analytic_integral(spark):
    """One box against one box in one quadrant, where the integral is a product of means."""
    o = spark.createDataFrame([(1, 10.0, 10.0, 11.0, 11.0), (2, 12.0, 30.0, 14.0, 40.0)], "object_id long, lo_0 double, lo_1 double, hi_0 double, hi_1 double")
    u = io.from_boxes(o, 2)
    got = probs(Q.mono(u, [0.0, 0.0], 1e-9, prune="none", kernel="quadrature", grid=8))
    want = 0.0
    for a, b in product(range(8), repeat=2):
        x, y = 10 + (a + 0.5) / 8, 10 + (b + 0.5) / 8
        want += 1 - max(0, min(1, (2 * x - 12) / 2)) * max(0, min(1, (2 * y - 30) / 10))
    assert got[1] == pytest.approx(want / 64)


def test_packed_boxes_cover_the_boxes(spark):
    rnd = random.Random(4)
    rows = [(0, 0.0, 100.0, 0.0, 0.0), (1, 100.0, 100.0, 50.0, 50.0)]
    for i in range(2, 200):
        a, b = sorted(rnd.uniform(0, 100) for _ in range(2)), sorted(rnd.uniform(0, 100) for _ in range(2))
        rows.append((i, *a, *b))
    boxes = spark.createDataFrame(rows, "object_id long, lo_0 double, hi_0 double, lo_1 double, hi_1 double")
    packed = cells.pack_boxes(boxes, 2, [0.0, 0.0], [100.0, 100.0], 12)
    got = {r.object_id: r for r in cells.unpack_boxes(packed, 2, [0.0, 0.0], [100.0, 100.0], 12).collect()}
    for i, *ends in rows:
        for low, high, x in ((ends[0], ends[1], 0), (ends[2], ends[3], 1)):
            assert got[i][f"lo_{x}"] <= low and high <= got[i][f"hi_{x}"]
            assert got[i][f"hi_{x}"] - got[i][f"lo_{x}"] <= high - low + 2 * 100 / 4096 + 1e-9
