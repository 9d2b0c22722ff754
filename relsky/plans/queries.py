"""Threshold queries: prune, then refine what is left."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.functions import exprs as X
from relsky.operators import prune as P
from relsky.operators import probability as R
from relsky.operators import reach as H
from relsky.operators.regions import bounded, pick_beta, with_query

TOLERANCE = 1e-12


@dataclass
class Uncertain:
    """A dataset of uncertain objects: boxes, and where known their samples and core boxes."""

    objects: DataFrame
    d: int
    samples: DataFrame | None = None
    core: DataFrame | None = None
    betas: tuple = field(default=())
    derived: bool = False  # boxes and core boxes are those of the samples
    settled: bool = False  # and all are written down


def settled(u: Uncertain) -> Uncertain:
    """The dataset with its samples and boxes written down once, where its boxes are those of the samples; else as it is."""
    from relsky.operators.regions import core_box_samples
    from relsky.sources.io import boxes_of

    if not u.derived or u.settled:
        return u
    samples = written(u.samples.select("object_id", "sample_id", *(f"x_{i}" for i in range(u.d)), "w"), "samples")
    objects = written(boxes_of(samples, u.d), "boxes")
    return Uncertain(objects, u.d, samples, core_box_samples(objects, samples, u.d, u.betas), u.betas, True, True)


def _core(a: Uncertain, beta: float) -> DataFrame:
    """Core boxes that hold those of ``beta``: no others are made where they come from the samples."""
    from relsky.operators.regions import core_box_samples

    return core_box_samples(a.objects, a.samples, a.d, (beta,)) if a.derived else a.core


def _checked(a: Uncertain, b: Uncertain, alpha: float, prune: str) -> None:
    if not 0 < alpha <= 1:
        raise ValueError("alpha is in (0, 1]")
    if a.d != b.d:
        raise ValueError("both datasets need the same dimensions")
    if prune not in ("none", "spatial", "probabilistic"):
        raise ValueError("prune is 'none', 'spatial' or 'probabilistic'")


def candidates(a: Uncertain, b: Uncertain, q, alpha: float = 1.0, prune: str = "probabilistic", own: bool = True, edge: str = "open", ties: str = "weak") -> DataFrame:
    """Objects of ``a`` that pruning with shadows of ``b`` leaves, with the query's columns."""
    _checked(a, b, alpha, prune)
    if ties == "strict" and edge == "closed":
        raise ValueError("closed edges need weak ties")
    framed = with_query(a.objects, a.d, q)
    if prune == "none":
        return framed
    many = isinstance(q, DataFrame)
    setter = P.setters(with_query(b.objects, b.d, q), b.d, own, edge, many=many)
    beta = pick_beta(alpha, a.betas) if prune == "probabilistic" and a.core is not None else 0.0
    if beta > 0:
        return P.core_survivors(framed, _core(a, beta), beta, setter, a.d, own, many)
    return P.survivors(framed, setter, a.d, own, ties=ties, many=many)


def refine(left: DataFrame, a: Uncertain, b: Uncertain, own: bool, kernel: str = "joint", ties: str = "weak", q_samples: int = 1, grid: int = 8, cdf=None, form: str = "auto", alpha: float | None = None, q=None, shares=(16,)) -> DataFrame:
    """Probabilities of the objects of ``left``; form 'pairs' joins objects, positions and helpers
    row by row. With ``alpha``, objects found to be below it on the way may be missing; with the query ``q`` as well, positions
    that cannot matter are told by bounds first, and the helpers' samples are written down once."""
    d = a.d
    if kernel not in ("joint", "independent", "quadrature"):
        raise ValueError("kernel is 'joint', 'independent' or 'quadrature'")
    spots = H.spots_of(q, d, q_samples) if form == "auto" and kernel == "joint" and alpha is not None and q is not None else None
    if spots is not None:
        return _refine_hopeful(left, a, b, own, ties, q_samples, alpha, spots, shares)
    points = R.object_positions(R.query_points(left, d, q_samples), a.samples, d, grid if kernel == "quadrature" else None)
    unit = getattr(cdf or X.uniform_cdf, "unit", None)
    if form == "auto" and (kernel == "joint" or unit is not None):
        found = R.position_probabilities(points, b.samples, d, own, ties, alpha) if kernel == "joint" else R.position_probabilities(points, b.objects, d, own, alpha=alpha, unit=unit)
        if found is not None:
            return found
    pairs = R.helper_pairs(left, b.objects, d, own)
    return R.probabilities(left, points, pairs, d, "joint" if kernel == "joint" else "box", ties, b.samples, b.objects, cdf)


def _refine_hopeful(left: DataFrame, a: Uncertain, b: Uncertain, own: bool, ties: str, q_samples: int, alpha: float, spots, shares) -> DataFrame:
    from relsky.sources.io import boxes_of

    helpers = b.samples if b.settled else written(b.samples.select("object_id", "sample_id", "w", *(f"x_{i}" for i in range(b.d))), "helpers")
    boxes = b.objects if b.settled else boxes_of(helpers, a.d)
    grids = H.histograms(helpers, spots, a.d)
    left = written(H.hopeful_objects(left, grids, a.d, own, alpha, spots, q_samples), "objects")
    at = R.query_points(left, a.d) if q_samples == 1 else left
    if left.count() <= R.MOST_IDS:
        at = F.broadcast(at)
    points = R.object_positions(at, helpers if a.samples is b.samples else a.samples, a.d)
    points = written(H.hopeful(points, grids, boxes, a.d, own, ties, alpha, spots, q_samples), "positions")
    found = R.position_probabilities(points, helpers, a.d, own, ties, alpha, shares=shares)
    if found is not None:
        return found
    left = points.groupBy("query_id", "object_id").agg(
        *(F.least(F.min(f"q_{i}"), F.min(2 * F.col(f"x_{i}") - F.col(f"q_{i}"))).alias(f"rlo_{i}") for i in range(a.d)),
        *(F.greatest(F.max(f"q_{i}"), F.max(2 * F.col(f"x_{i}") - F.col(f"q_{i}"))).alias(f"rhi_{i}") for i in range(a.d)), F.max("n").alias("n"), F.max("total").alias("total"),
    )
    framed = left.select("query_id", "object_id", *((F.col(f"r{p}_{i}") + s * 1e-9).alias(f"r{p}_{i}") for p, s in (("lo", -1), ("hi", 1)) for i in range(a.d)))
    pairs = R.meeting_pairs(framed, boxes, a.d, own)
    some = R.probabilities(left, points.drop("n", "total"), pairs, a.d, "joint", ties, helpers)
    held = points.groupBy("query_id", "object_id").agg((F.sum("w") / F.max("total")).alias("held"))
    return some.join(held, ["query_id", "object_id"]).select("query_id", "object_id", (F.col("prob") * F.col("held")).alias("prob"), "prob_stderr")


def written(df: DataFrame, name: str) -> DataFrame:
    """The frame, written down once and read back."""
    from relsky.streaming.pipes import scratch

    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _answer(a, b, q, alpha, own, prune, kernel, ties, q_samples, grid, cdf, early_stop) -> DataFrame:
    if kernel == "joint":
        one = a is b
        a = settled(a)
        b = a if one else settled(b)
    left = candidates(a, b, q, alpha, prune, own, ties=ties)
    # early stop: more rounds over a part of the helpers, each of which bounds the probabilities from above
    found = refine(left, a, b, own, kernel, ties, q_samples, grid, cdf, alpha=alpha, q=q, shares=(256, 64, 16, 4) if early_stop else (16,))
    return found.filter(F.col("prob") >= alpha - TOLERANCE).select("query_id", "object_id", "prob")


def mono(u: Uncertain, q, alpha: float, *, prune="probabilistic", kernel="joint", ties="weak", q_samples=1, grid=8, cdf=None, early_stop=False) -> DataFrame:
    """``(query_id, object_id, prob)``: objects on whose relative skyline, among all objects of the
    dataset, the query is with probability at least ``alpha``."""
    return _answer(u, u, q, alpha, True, prune, kernel, ties, q_samples, grid, cdf, early_stop)


def bi(a: Uncertain, b: Uncertain, q, alpha: float, *, prune="probabilistic", kernel="joint", ties="weak", q_samples=1, grid=8, cdf=None, early_stop=False) -> DataFrame:
    """The same for objects of ``a`` against rivals from ``b``."""
    return _answer(a, b, q, alpha, False, prune, kernel, ties, q_samples, grid, cdf, early_stop)


def linear_scan(a: Uncertain, b: Uncertain | None, q, alpha: float, *, kernel="joint", ties="weak", limit: int | None = None, force: bool = False) -> DataFrame:
    """The exhaustive baseline: every object against every other one, no pruning and no reach box; with ``limit`` given it is
    refused beyond so many pairs. Samples are scanned block by block, boxes pair by pair."""
    own = b is None
    b = a if own else b
    framed = with_query(a.objects, a.d, q)
    if limit is not None and not force and framed.count() * b.objects.count() > limit:
        raise ValueError("too many pairs for a linear scan; use force=True")
    at = R.query_points(framed, a.d)
    points = R.object_positions(at, a.samples, a.d)
    if kernel == "joint":
        found = R.scan_probabilities(points, b.samples, a.d, own, ties, alpha)
        return found.filter(F.col("prob") >= alpha - TOLERANCE).select("query_id", "object_id", "prob")
    p = b.objects.select(F.col("object_id").alias("p_id"))
    pairs = framed.select("query_id", "object_id").crossJoin(p)
    pairs = pairs.filter("p_id <> object_id") if own else pairs
    found = R.probabilities(framed, points, pairs, a.d, "box", ties, b.samples, b.objects)
    return found.filter(F.col("prob") >= alpha - TOLERANCE).select("query_id", "object_id", "prob")


def naive_bi(a: Uncertain, b: Uncertain, q, alpha: float, most: int | None = None) -> DataFrame:
    """The straightforward two-dataset baseline: for every object of ``a`` a one-dataset query over ``b`` and that object. The rivals'
    shadows are the same in every run, and the guest's own shadow does not prune it; so the setters, those of one dataset, are
    found once and each guest meets them. ``most``: refused beyond so many runs. ``q`` is one query point."""
    d = a.d
    guests = a.objects if most is None else bounded(a.objects, most)
    setter = P.setters(with_query(b.objects, d, q), d, True)
    left = P.survivors(with_query(guests, d, q), setter, d, False)
    found = refine(left, a, b, False, alpha=alpha, q=q).filter(F.col("prob") >= alpha - TOLERANCE)
    return found.select("query_id", "object_id", "prob")


def reverse_skyline(df: DataFrame, id_col: str, dims: list[str], q, ties: str = "strict", other: DataFrame | None = None) -> DataFrame:
    """Certain points: rows that no other row keeps from having the query on their relative skyline.
    The rivals of a row lie in its reach box, so the join is the one of refinement."""
    d = len(dims)
    boxes = lambda x: x.select(F.col(id_col).cast("long").alias("object_id"), *(F.col(c).cast("double").alias(f"lo_{i}") for i, c in enumerate(dims)), *(F.col(c).cast("double").alias(f"hi_{i}") for i, c in enumerate(dims)))
    a, own = boxes(df), other is None
    b = a if own else boxes(other)
    left = P.survivors(with_query(a, d, q), P.setters(with_query(b, d, q), d, own), d, own, ties="strict" if ties == "strict" else "weak")
    pairs = R.helper_pairs(left, b, d, own)
    u = left.select("object_id", *(F.col(f"lo_{i}").alias(f"u_{i}") for i in range(d)))
    p = b.select(F.col("object_id").alias("p_id"), *(F.col(f"lo_{i}").alias(f"p_{i}") for i in range(d)))
    beaten = pairs.join(u, "object_id").join(p, "p_id").filter(X.rel_dominates(X.dims("p", d), X.literals(q), X.dims("u", d), ties)).select("object_id").distinct()
    return left.select("object_id").join(beaten, "object_id", "left_anti")


def _from_index(a, b, q, alpha: float, own: bool, prune: str, kernel: str, wave: int) -> DataFrame:
    from relsky.operators import traverse as T

    setter, _ = T.setters_by_wave(b, q, own, wave)
    leaves = T.answer_leaves(a, setter, q, own)
    framed = with_query(T.read_leaves(a, leaves), a.d, q)
    beta = pick_beta(alpha, a.betas) if prune == "probabilistic" and a.core is not None else 0.0
    left = P.core_survivors(framed, a.core, beta, setter, a.d, own) if beta > 0 else P.survivors(framed, setter, a.d, own)
    helpers = T.read_leaves(b, T.helper_leaves(b, left))
    samples = None if b.samples is None else b.samples.join(helpers.select("object_id"), "object_id", "left_semi")
    found = refine(left, Uncertain(a.data, a.d, a.samples), Uncertain(helpers, b.d, samples), own, kernel, alpha=alpha, q=q)
    return found.filter(F.col("prob") >= alpha - TOLERANCE).select("query_id", "object_id", "prob")


def mono_indexed(index, q, alpha: float, *, prune="probabilistic", kernel="joint", wave: int = 16) -> DataFrame:
    """``mono`` in its three phases over a ``traverse.BoxIndex``: shadows from the nearest leaves, wave by wave; answers from the
    leaves that no shadow covers; helpers from the leaves within reach of what is left. ``q`` is one query point."""
    return _from_index(index, index, q, alpha, True, prune, kernel, wave)


def bi_indexed(a, b, q, alpha: float, *, prune="probabilistic", kernel="joint", wave: int = 16) -> DataFrame:
    """``bi`` over two indexes."""
    return _from_index(a, b, q, alpha, False, prune, kernel, wave)


def mono_roles(u: Uncertain, q, alpha: float = 1.0, prune: str = "spatial") -> DataFrame:
    """Every object's part in the query, before any refinement: ``survivor`` of the pruning, ``setter`` of a shadow that prunes,
    ``helper`` within reach of another object that survives."""
    left = candidates(u, u, q, alpha, prune)
    setter = P.setters(with_query(u.objects, u.d, q), u.d, True)
    helping = R.helper_pairs(left, u.objects, u.d, True, places=6).select(F.col("p_id").alias("object_id")).distinct()
    out = u.objects.select("object_id")
    for name, some in (("survivor", left), ("setter", setter), ("helper", helping)):
        out = out.join(some.select("object_id", F.lit(True).alias(name)), "object_id", "left")
    return out.na.fill(False, ["survivor", "setter", "helper"])
