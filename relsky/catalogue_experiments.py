"""Named queries for the index, the experiments and the measures, and the operators that they use; each with its definition as SQL."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import DoubleType

from relsky.catalogue import (
    _BOX, _DOMAIN, _REACH, CUSTOMERS, DAYS, MIDDLE, ORIGIN, PART_Q, PARTS, WEEKS, answer, beats, core_sql, core_survivors_sql, inside, near, prob_sql,
    quadrature_sql, query, shadow_sql, survivors_sql, weighted,
)
from relsky.catalogue_more import ORACLES, QUERIES, _margin
from relsky.functions import exprs as X
from relsky.functions import sqlface
from relsky.operators import cells as C
from relsky.operators import regions as G
from relsky.operators import skyline as S
from relsky.operators import traverse as T
from relsky.plans import queries as Q
from relsky.plans import workloads as W
from relsky.sources import datagen, fixtures, io
from relsky.streaming import monitor, pipes

__all__ = ["ORACLES", "QUERIES"]

# ---- answers from an index --------------------------------------------------------------------

LEAF = 400


def stored(spark, u):
    """The dataset as an index on files, opened again. Samples and boxes are written down first: the index reads them several times."""
    path, samples = pipes.scratch(spark, "index"), Q.written(u.samples.select("object_id", "sample_id", "x_0", "x_1", "w"), "samples")
    held = io.from_samples(samples, u.d, u.betas)
    boxes = Q.written(held.objects, "boxes")
    io.save(Q.Uncertain(boxes, u.d, samples, G.core_box_samples(boxes, samples, u.d, u.betas), u.betas), path, LEAF)
    return T.open_index(spark, path, u.d, u.betas)


@query("mono_indexed", prob_sql("user_weeks", None, MIDDLE, 0.2))
def _(spark, d):
    return answer(Q.mono_indexed(stored(spark, fixtures.user_weeks(spark, d)), MIDDLE, 0.2, wave=4))


@query("bi_indexed", prob_sql("even_weeks", "odd_weeks", MIDDLE, 0.2))
def _(spark, d):
    a, b = (stored(spark, fixtures.user_weeks(spark, d, k)) for k in (0, 1))
    return answer(Q.bi_indexed(a, b, MIDDLE, 0.2, wave=4))


def band_of(boxes: str, q, k: int) -> str:
    return f"SELECT * FROM ({shadow_sql(boxes, q)}) a WHERE (SELECT count(*) FROM ({shadow_sql(boxes, q)}) b WHERE b.orthant = a.orthant AND {beats(['b.dist_0', 'b.dist_1'], ['a.dist_0', 'a.dist_1'])}) < {k}"


_MEET = "p.object_id <> r.object_id AND p.lo_0 <= rhi_0 AND p.hi_0 >= rlo_0 AND p.lo_1 <= rhi_1 AND p.hi_1 >= rlo_1"


@query("mono_roles", f"""
  WITH b AS ({WEEKS}), left_ AS ({survivors_sql(WEEKS, None, MIDDLE)}), band AS ({band_of(WEEKS, MIDDLE, 2)}),
  r AS (SELECT object_id, {_REACH} FROM b WHERE object_id IN (SELECT object_id FROM left_))
  SELECT object_id, object_id IN (SELECT object_id FROM left_) AS survivor, object_id IN (SELECT object_id FROM band) AS setter,
         object_id IN (SELECT p.object_id FROM r JOIN b p ON {_MEET}) AS helper FROM b""")
def _(spark, d):
    return Q.mono_roles(fixtures.user_weeks(spark, d), MIDDLE)


# ---- core boxes by quantiles --------------------------------------------------------------------

_RANKS = f"""
  SELECT *, {', '.join(f'rank() OVER (PARTITION BY object_id ORDER BY x_{i}) - 1 AS below_{i}, rank() OVER (PARTITION BY object_id ORDER BY x_{i} DESC) - 1 AS above_{i}' for i in range(2))},
         count(*) OVER (PARTITION BY object_id) AS n FROM ({fixtures.SQL['user_weeks']})"""
_QUANTILES = f"SELECT object_id, {', '.join(f'max(x_{i}) FILTER (below_{i} <= n * 0.1 + 1e-7) AS clo_{i}, min(x_{i}) FILTER (above_{i} <= n * 0.1 + 1e-7) AS chi_{i}' for i in range(2))} FROM ({_RANKS}) GROUP BY object_id"


@query("core_box_quantile", f"""
  SELECT q.object_id, clo_0, chi_0, clo_1, chi_1, round(avg((x_0 BETWEEN clo_0 AND chi_0 AND x_1 BETWEEN clo_1 AND chi_1)::INT), 6) AS mass
  FROM ({_QUANTILES}) q JOIN ({fixtures.SQL['user_weeks']}) s ON s.object_id = q.object_id GROUP BY ALL""")
def _(spark, d):
    c = G.core_box_quantile(fixtures.user_weeks(spark, d).samples, 2, [0.4])
    return c.select("object_id", "clo_0", "chi_0", "clo_1", "chi_1", F.round("mass", 6).alias("mass"))


@query("core_mass_kept", "SELECT how, beta::DOUBLE AS beta, 0::BIGINT AS below FROM (SELECT unnest(['quantile', 'samples']) AS how) CROSS JOIN (SELECT unnest([0.0, 0.2, 0.4, 0.6, 0.8]) AS beta)")
def _(spark, d):
    """Boxes that hold less than they promise, over weighted and unweighted objects: there must be none."""
    out = None
    for u in (fixtures.user_weeks(spark, d), fixtures.order_zones(spark, d)):
        for how, c in (("quantile", G.core_box_quantile(u.samples, 2, io.BETAS)), ("samples", u.core)):
            one = c.select(F.lit(how).alias("how"), "beta", (F.col("mass") < 1 - F.col("beta") - 1e-6).cast("long").alias("low"))
            out = one if out is None else out.unionByName(one)
    return out.groupBy("how", "beta").agg(F.sum("low").alias("below"))


# ---- kernels and margins ------------------------------------------------------------------------


def _side_share(i: int, q) -> str:
    z, u = f"{q[i]}::DOUBLE", f"u.x_{i}"
    a, b = f"least({z}, 2 * {u} - {z})", f"greatest({z}, 2 * {u} - {z})"
    cdf = lambda x: f"least(1.0::DOUBLE, greatest(0.0::DOUBLE, ({x} - p.lo_{i}) / (p.hi_{i} - p.lo_{i})))"
    return f"(CASE WHEN p.hi_{i} <= p.lo_{i} THEN (p.lo_{i} BETWEEN {a} AND {b})::INT ELSE {cdf(b)} - {cdf(a)} END)"


@query("mono_box_kernel", f"""
  SELECT 0::BIGINT AS query_id, object_id, round(prob, 6) AS prob FROM (
    SELECT object_id, sum(w * keep) / sum(w) AS prob FROM (
      SELECT u.object_id, u.sample_id, u.w, product(1 - {_side_share(0, ORIGIN)} * {_side_share(1, ORIGIN)}) AS keep
      FROM ({weighted('user_weeks')}) u JOIN ({WEEKS}) p ON p.object_id <> u.object_id GROUP BY ALL) GROUP BY object_id)
  WHERE prob >= 0.1 - 1e-12""")
def _(spark, d):
    return answer(Q.mono(fixtures.user_weeks(spark, d), ORIGIN, 0.1, kernel="independent"))


def _normal(t: str) -> str:
    z = f"((({t}) * 2 - 1) * 2.0::DOUBLE / sqrt(2.0::DOUBLE))"
    s = f"(1 / (1 + 0.3275911::DOUBLE * abs({z})))"
    # fixed values: formula 7.1.26 of the Handbook of Mathematical Functions
    poly = f"(((((1.061405429::DOUBLE * {s} - 1.453152027::DOUBLE) * {s} + 1.421413741::DOUBLE) * {s} - 0.284496736::DOUBLE) * {s} + 0.254829592::DOUBLE) * {s})"
    return f"least(1.0::DOUBLE, greatest(0.0::DOUBLE, (sign({z}) * (1 - {poly} * exp(-{z} * {z})) / {math.erf(math.sqrt(2.0))!r}::DOUBLE + 1) / 2))"


_margin("mono_normal", X.normal_cdf, _normal)

_DRAWN = ", ".join(f"lo_{i} + (hi_{i} - lo_{i}) * (('0x' || substr(md5(concat(object_id, '/', k, ':s{i}')), 1, 8))::BIGINT / 4294967296.0::DOUBLE) AS x_{i}" for i in range(2))


@query("drawn_samples", f"SELECT object_id, count(*) AS n, round(avg(x_0), 6) AS mean_0, round(avg(x_1), 6) AS mean_1, 1.0::DOUBLE AS mass FROM (SELECT object_id, {_DRAWN} FROM ({PARTS}) CROSS JOIN range(20) r(k)) GROUP BY object_id")
def _(spark, d):
    s = datagen.draw_samples(fixtures.parts(spark, d).objects, 2, 20)
    return s.groupBy("object_id").agg(F.count("*").alias("n"), F.round(F.avg("x_0"), 6).alias("mean_0"), F.round(F.avg("x_1"), 6).alias("mean_1"), F.round(F.sum("w"), 9).alias("mass"))


@query("sampling_error", f"SELECT samples::BIGINT AS samples, (SELECT count(*) FROM ({quadrature_sql(PARTS, None, PART_Q, 0.2, 4)})) AS objects, true AS within FROM (SELECT unnest([20, 100]) AS samples)")
def _(spark, d):
    """Probabilities from 20 and from 100 drawn positions against a quadrature: whether the mean error is what the standard errors say."""
    u, out = fixtures.parts(spark, d), None
    fine = Q.mono(u, PART_Q, 0.2, prune="spatial", kernel="quadrature", grid=4).select("object_id", F.col("prob").alias("exact"))
    for n in (20, 100):
        left = Q.candidates(u, u, PART_Q, prune="spatial").join(fine.select("object_id"), "object_id", "left_semi")
        drawn = Q.Uncertain(u.objects, 2, datagen.draw_samples(u.objects, 2, n))
        found = Q.refine(left, drawn, u, True, "independent").join(fine, "object_id")
        error = F.avg(F.abs(F.col("prob") - F.col("exact"))) <= 2 * F.avg("prob_stderr") + 0.02
        one = found.agg(F.count("*").alias("objects"), F.coalesce(error, F.lit(True)).alias("within")).withColumn("samples", F.lit(n).cast("long"))
        out = one if out is None else out.unionByName(one)
    return out


_HILBERT = """
  WITH RECURSIVE h AS (
    SELECT object_id, floor(lo_0)::BIGINT AS x, floor(lo_1)::BIGINT AS y, 0::BIGINT AS key, 29::BIGINT AS b FROM (%s)
    UNION ALL
    SELECT object_id, CASE WHEN u = 0 AND r = 1 THEN l - yy WHEN u = 0 THEN yy ELSE xx END, CASE WHEN u = 0 AND r = 1 THEN l - xx WHEN u = 0 THEN xx ELSE yy END,
           key + (xor(3 * r, u) << (2 * b)), b - 1
    FROM (SELECT *, (x >> b) & 1 AS r, (y >> b) & 1 AS u, (1::BIGINT << b) - 1 AS l, x & ((1::BIGINT << b) - 1) AS xx, y & ((1::BIGINT << b) - 1) AS yy FROM h WHERE b >= 0))
  SELECT object_id, key FROM h WHERE b = -1"""


@query("hilbert_keys", _HILBERT % DAYS)
def _(spark, d):
    cells = fixtures.user_days(spark, d).objects.select("object_id", F.floor("lo_0").alias("x"), F.floor("lo_1").alias("y"))
    return cells.select("object_id", sqlface.hilbert_key("x", "y").alias("key"))


# ---- cells --------------------------------------------------------------------------------------


def _cells_sql(cells: list[tuple]) -> str:
    """cells: (level, id, parent, low, high)."""
    number = lambda x: f"'{'-' if x < 0 else ''}Infinity'::DOUBLE" if math.isinf(x) else f"{x}::DOUBLE"
    rows = ", ".join(f"({level}, {k}, {parent}, {number(lo[0])}, {number(lo[1])}, {number(hi[0])}, {number(hi[1])})" for level, k, parent, lo, hi in cells)
    return f"SELECT * FROM (VALUES {rows}) c(level, cell_id, parent, qlo_0, qlo_1, qhi_0, qhi_1)"


def _cell_counts(cells: str) -> str:
    """Per cell the shadows within the 2-skyband of their orthant, and the objects in no shadow of another."""
    cast = shadow_sql("SELECT * FROM b CROSS JOIN c", ["qlo_0", "qlo_1"], edge="closed", qhi=["qhi_0", "qhi_1"]).replace("SELECT object_id,", "SELECT level, cell_id, object_id,", 1)
    aside = " AND ".join(f"(o.lo_{i} > qhi_{i} OR o.hi_{i} < qlo_{i})" for i in range(2))
    return f"""
      WITH b AS ({WEEKS}), c AS ({cells}), s AS ({cast}),
      setters AS (SELECT level, cell_id, count(*) AS setters FROM s a WHERE (SELECT count(*) FROM s b WHERE b.level = a.level AND b.cell_id = a.cell_id AND b.orthant = a.orthant AND {beats(['b.dist_0', 'b.dist_1'], ['a.dist_0', 'a.dist_1'])}) < 2 GROUP BY ALL),
      alive AS (SELECT level, cell_id, count(*) AS survivors FROM (SELECT * FROM b CROSS JOIN c) o
        WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.level = o.level AND s.cell_id = o.cell_id AND s.object_id <> o.object_id AND {inside()} AND {aside}) GROUP BY ALL)
      SELECT c.*, coalesce(setters, 0) AS setters, coalesce(survivors, 0) AS survivors FROM c LEFT JOIN setters USING (level, cell_id) LEFT JOIN alive USING (level, cell_id)"""


def _grid(g: int) -> list[tuple]:
    cuts, out = C.coarse_grid(None, g, _DOMAIN), []
    for i in range(g):
        for j in range(g):
            out.append((0, i * 100_000 + j, 0, *C.cell_box([i, j], cuts)))
    return out


@query("cell_space", f"SELECT cell_id::BIGINT AS cell_id, setters, survivors FROM ({_cell_counts(_cells_sql(_grid(4)))})")
def _(spark, d):
    u = fixtures.user_weeks(spark, d)
    return C.cell_space(C.precompute(u, None, C.all_cells(spark, C.coarse_grid(u, 4, _DOMAIN))))


def _halved(depth: int) -> list[tuple]:
    out, last = [], [(0, 0, 0, [0.0, 0.0], [480.0, 24.0])]
    for level in range(depth + 1):
        out += last
        parts = []
        for _, k, _, lo, hi in last:
            mid = [(a + b) / 2 for a, b in zip(lo, hi, strict=True)]
            for part in range(4):
                up = [part & 1, part >> 1]
                parts.append((level + 1, k * 4 + part, k, [m if x else a for x, m, a in zip(up, mid, lo, strict=True)], [b if x else m for x, m, b in zip(up, mid, hi, strict=True)]))
        last = parts
    return out


@query("split_cells", f"""
  WITH n AS ({_cell_counts(_cells_sql(_halved(2)))})
  SELECT n.cell_id::BIGINT AS query_id, n.qlo_0, n.qlo_1, n.qhi_0, n.qhi_1, n.survivors, n.level::BIGINT AS level FROM n
  LEFT JOIN n p ON p.level = n.level - 1 AND p.cell_id = n.parent LEFT JOIN n g ON g.level = n.level - 2 AND g.cell_id = p.parent
  WHERE (n.survivors <= 300 OR n.level = 2) AND coalesce(p.survivors, 301) > 300 AND coalesce(g.survivors, 301) > 300""")
def _(spark, d):
    one = spark.createDataFrame([(0, 0.0, 0.0, 480.0, 24.0)], "query_id long, qlo_0 double, qlo_1 double, qhi_0 double, qhi_1 double")
    return C.refine_grid(fixtures.user_weeks(spark, d), None, one, 300, depth=2)


_MID_SHADOWS = shadow_sql(WEEKS, _BOX[0], edge="closed", qhi=_BOX[1])
_ASIDE = " AND ".join(f"(o.clo_{i} > {_BOX[1][i]} OR o.chi_{i} < {_BOX[0][i]})" for i in range(2))


@query("cell_lists_by_beta", " UNION ALL ".join(f"SELECT {b}::DOUBLE AS beta, object_id FROM ({core_sql('user_weeks', b)}) o WHERE NOT EXISTS (SELECT 1 FROM ({_MID_SHADOWS}) s WHERE s.object_id <> o.object_id AND {inside(lo='clo', hi='chi')} AND {_ASIDE})" for b in io.BETAS))
def _(spark, d):
    """The survivors of the middle cell for every stored trimmed share."""
    one = spark.createDataFrame([(0, *_BOX[0], *_BOX[1])], "query_id long, qlo_0 double, qlo_1 double, qhi_0 double, qhi_1 double")
    return C.precompute_betas(fixtures.user_weeks(spark, d), None, one, io.BETAS).select("beta", "object_id")


# ---- measures and baselines ---------------------------------------------------------------------

_REACH_0 = _REACH.replace(str(MIDDLE[0]), str(ORIGIN[0])).replace(str(MIDDLE[1]), str(ORIGIN[1]))


@query("measures_mono", f"""
  WITH b AS ({WEEKS}), k AS ({core_survivors_sql('user_weeks', None, ORIGIN, 0.2)}), r AS (SELECT object_id, {_REACH_0} FROM b WHERE object_id IN (SELECT object_id FROM k)),
  n AS (SELECT (SELECT count(*) FROM b) AS objects, (SELECT count(*) FROM k) AS survivors, (SELECT count(*) FROM r JOIN b p ON {_MEET}) AS helpers, (SELECT count(*) FROM ({prob_sql('user_weeks', None, ORIGIN, 0.3)})) AS answers)
  SELECT objects, survivors, 100.0::DOUBLE * survivors / objects AS candidate_pct, helpers::DOUBLE / greatest(survivors, 1) AS helpers_per_survivor, answers, survivors - answers AS false_alarms FROM n""")
def _(spark, d):
    return W.measures(fixtures.user_weeks(spark, d), ORIGIN, 0.3)


@query("tests_counted", f"""
  WITH b AS ({WEEKS}), s AS ({shadow_sql(WEEKS, ORIGIN)}), band AS ({band_of(WEEKS, ORIGIN, 2)}), k AS ({survivors_sql(WEEKS, None, ORIGIN)}),
  r AS (SELECT object_id, n_samples, {_REACH_0} FROM b WHERE object_id IN (SELECT object_id FROM k))
  SELECT (SELECT count(*) FROM s JOIN band USING (orthant)) AS pruning, (SELECT coalesce(sum(r.n_samples * p.n_samples), 0)::BIGINT FROM r JOIN b p ON {_MEET}) AS refining,
         (SELECT sum(a.n_samples * p.n_samples)::BIGINT FROM b a JOIN b p ON a.object_id <> p.object_id) AS scan""")
def _(spark, d):
    return W.tests_counted(fixtures.user_weeks(spark, d), ORIGIN)


_CENTRES = f"SELECT object_id, (lo_0 + hi_0) / 2 AS x_0, (lo_1 + hi_1) / 2 AS x_1 FROM ({WEEKS})"


@query("centre_contrast", f"""
  WITH c AS ({_CENTRES}), a AS (SELECT object_id FROM c u WHERE NOT EXISTS (SELECT 1 FROM c p WHERE p.object_id <> u.object_id AND {near('p', 'u', ORIGIN)})),
  l AS (SELECT object_id FROM ({prob_sql('user_weeks', None, ORIGIN, 0.2)})),
  n AS (SELECT (SELECT count(*) FROM a) AS precise, (SELECT count(*) FROM l) AS likely, (SELECT count(*) FROM a JOIN l USING (object_id)) AS common)
  SELECT precise, likely, common, round(common::DOUBLE / greatest(precise + likely - common, 1), 6) AS jaccard FROM n""")
def _(spark, d):
    return W.centre_contrast(fixtures.user_weeks(spark, d), ORIGIN, 0.2)


@query("scan_estimate")
def _(spark, d):
    return W.scan_estimate(fixtures.user_weeks(spark, d), ORIGIN, 0.2)


@query("filter_time")
def _(spark, d):
    return W.filter_time(stored(spark, fixtures.user_weeks(spark, d)), MIDDLE, 0.2)


@query("speedup_mono")
def _(spark, d):
    u = fixtures.user_weeks(spark, d)
    few = Q.Uncertain(u.objects.filter("object_id < 500000"), 2, u.samples.filter("object_id < 500000"))  # users 0 to 49: the scan is quadratic
    return W.speedup(few, ORIGIN, 0.2)


# ---- experiments --------------------------------------------------------------------------------

Q5 = [400.0, 500.0, 600.0, 500.0, 450.0]
BETAS, RADII, DIMS = (0.0, 0.2, 0.4, 0.6, 0.8), (2.0, 3.0, 4.0, 5.0), (2, 3, 4, 5)
LINES = "(SELECT DISTINCT l_orderkey * 8 + l_linenumber AS k FROM lineitem)"
BASES = {"part": ("part", "p_partkey"), "orders": ("orders", "o_orderkey"), "lineitem": (LINES, "k")}


def _base(spark, d, name):
    if name == "lineitem":
        return io.load(spark, d, "lineitem").select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("k")).distinct(), F.col("k")
    return io.load(spark, d, name), F.col(BASES[name][1])


def _alive_sql(a: str, b: str | None, d: int, betas) -> str:
    """``(beta, objects, survivors)`` of boxes ``a`` trimmed by each share against shadows of ``b``. A box within a shadow lies on the
    shadow's sides of the query, so shadows and boxes meet by orthant."""
    shrink = f"power(1 - beta, 1.0::DOUBLE / {d}) / 2"
    ends = ", ".join(f"(lo_{i} + hi_{i}) / 2 - (hi_{i} - lo_{i}) * {shrink} AS lo_{i}, (lo_{i} + hi_{i}) / 2 + (hi_{i} - lo_{i}) * {shrink} AS hi_{i}" for i in range(d))
    own = "s.object_id <> o.object_id AND" if b is None else ""
    sides = " + ".join(f"(CASE WHEN {Q5[i]}::DOUBLE < lo_{i} THEN 1 WHEN hi_{i} < {Q5[i]}::DOUBLE THEN 0 END) * {1 << i}" for i in range(d))
    values = ", ".join(f"{x}::DOUBLE" for x in betas)
    return f"""
      SELECT o.beta, count(*) AS objects, count(*) FILTER (NOT hit) AS survivors FROM (
        SELECT o.beta, EXISTS (SELECT 1 FROM ({shadow_sql('SELECT * FROM ' + (b or a), Q5[:d], d)}) s WHERE {own} s.orthant = o.side AND {inside(d)}) AS hit
        FROM (SELECT *, {sides} AS side FROM (SELECT object_id, beta, {ends} FROM {a} CROSS JOIN (SELECT unnest([{values}]) AS beta))) o) o GROUP BY o.beta"""


def _mono_sql(base, betas=(0.0,), ds=(3,), radii=(3.0,), families=datagen.FAMILIES, extra="") -> str:
    table, key = BASES[base]
    return " UNION ALL ".join(
        f"SELECT beta, objects, survivors, '{f}' AS family, {d} AS d, {r}::DOUBLE AS rmax{extra} FROM ({_alive_sql(datagen.objects_sql(table, key, f, d, rmax=r), None, d, betas)})" for f in families for d in ds for r in radii
    )


def _bi_sql(base, betas=(0.0,), ds=(3,), pairs=W.PAIRS, extra="", other=None) -> str:
    (table, key), (second, k2) = BASES[base], BASES[other or base]
    return " UNION ALL ".join(
        f"SELECT beta, objects, survivors, '{a}-{b}' AS family, {d} AS d{extra} FROM ({_alive_sql(datagen.objects_sql(table, key, a, d), datagen.objects_sql(second, f'{k2} + {W.SECOND}', b, d), d, betas)})" for a, b in pairs for d in ds
    )


@query("sweep_mono_beta", _mono_sql("part", BETAS))
def _(spark, d):
    return W.sweep_mono(*_base(spark, d, "part"), Q5, betas=BETAS)


@query("sweep_mono_radius", _mono_sql("part", radii=RADII))
def _(spark, d):
    return W.sweep_mono(*_base(spark, d, "part"), Q5, radii=RADII)


@query("sweep_mono_dim", _mono_sql("part", ds=DIMS))
def _(spark, d):
    return W.sweep_mono(*_base(spark, d, "part"), Q5, ds=DIMS)


@query("sweep_mono_size", " UNION ALL ".join(_mono_sql(b, extra=f", '{b}' AS base") for b in ("part", "orders")) + " UNION ALL " + _mono_sql("lineitem", families=("lUrU",), extra=", 'lineitem' AS base"))
def _(spark, d):
    parts = (W.sweep_mono(*_base(spark, d, b), Q5, families=("lUrU",) if b == "lineitem" else datagen.FAMILIES).withColumn("base", F.lit(b)) for b in BASES)
    out = next(parts)
    for p in parts:
        out = out.unionByName(p)
    return out


@query("sweep_bi_beta", _bi_sql("part", BETAS))
def _(spark, d):
    return W.sweep_bi(*_base(spark, d, "part"), Q5, betas=BETAS)


@query("sweep_bi_dim", _bi_sql("part", ds=DIMS))
def _(spark, d):
    return W.sweep_bi(*_base(spark, d, "part"), Q5, ds=DIMS)


@query("sweep_bi_size", " UNION ALL ".join(_bi_sql(b, extra=f", '{b}' AS base") for b in ("part", "orders")) + " UNION ALL " + _bi_sql("part", extra=", 'part against orders' AS base", other="orders"))
def _(spark, d):
    sets = [(b, _base(spark, d, b), None) for b in ("part", "orders")] + [("part against orders", _base(spark, d, "part"), _base(spark, d, "orders"))]
    out = None
    for name, base, other in sets:
        one = W.sweep_bi(*base, Q5, other=other).withColumn("base", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


VARIED = {"skew 2": ("lSrU", {"skew": 2}), "skew 8": ("lSrU", {"skew": 8}), "mean 2.5": ("lUrU", {"rmin": 2.0}), "mean 4": ("lUrU", {"rmin": 3.0, "rmax": 5.0}), "narrow bell": ("lUrG", {"spread": "deviation"}), "wide bell": ("lUrG", {})}


@query("sweep_variations", " UNION ALL ".join(f"SELECT '{n}' AS variation, objects, survivors FROM ({_alive_sql(datagen.objects_sql('part', 'p_partkey', f, 3, **o), None, 3, (0.0,))})" for n, (f, o) in VARIED.items()))
def _(spark, d):
    base, key = _base(spark, d, "part")
    cases = [datagen.objects(base, key, family, 3, **options) for family, options in VARIED.values()]
    return W.survivors_by_beta(cases, None, 3, Q5[:3], (0.0,), [{"variation": n} for n in VARIED]).drop("beta")


# ---- streams ------------------------------------------------------------------------------------


@query("stream_latest", "SELECT event_type, count(*) AS n, round(max(value), 4)::DOUBLE AS top FROM events GROUP BY event_type")
def _(spark, d):
    counts = pipes.readings(spark, d).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.max("value"), 4).alias("top"))
    return pipes.latest(counts, ["event_type"], pipes.scratch(spark, "latest"))


_SHARE_0 = [_side_share(i, ORIGIN) for i in range(2)]


@query("window_alarm", f"""
  WITH w AS (SELECT user_id AS object_id, time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS start, value::DOUBLE AS v, extract(hour FROM ts) + extract(minute FROM ts) / 60.0::DOUBLE AS h FROM events),
  b AS (SELECT object_id, start, min(v) AS lo_0, max(v) AS hi_0, min(h) AS lo_1, max(h) AS hi_1 FROM w GROUP BY ALL HAVING start + INTERVAL 7 DAY <= (SELECT max(ts) FROM events) - INTERVAL 2 HOUR),
  u AS (SELECT object_id, start, g.g * 2 + k.k AS us, lo_0 + (hi_0 - lo_0) * (g.g + 0.5::DOUBLE) / 2 AS x_0, lo_1 + (hi_1 - lo_1) * (k.k + 0.5::DOUBLE) / 2 AS x_1 FROM b CROSS JOIN range(2) g(g) CROSS JOIN range(2) k(k)),
  f AS (SELECT start, object_id, avg(keep) AS prob FROM (SELECT u.start, u.object_id, u.us, product(1 - {_SHARE_0[0]} * {_SHARE_0[1]}) AS keep FROM u JOIN b p ON p.start = u.start AND p.object_id <> u.object_id GROUP BY ALL) GROUP BY ALL)
  SELECT start, count(object_id) AS answers, count(object_id) > 3 AS alarm FROM (SELECT DISTINCT start FROM b) LEFT JOIN (SELECT * FROM f WHERE prob >= 0.2 - 1e-12) USING (start) GROUP BY start""")
def _(spark, d):
    """An alarm for each week that has closed: more than three users whose readings the query may lead."""
    at = pipes.scratch(spark, "alarm")
    sink = lambda df, batch_id: df.write.mode("append").parquet(f"{at}/rows")
    running = monitor.window_alarm(pipes.readings(spark, d), ORIGIN, 0.2, 3, sink, "7 days").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    running.awaitTermination()
    return spark.read.parquet(f"{at}/rows").select(F.col("start").cast("timestamp_ntz").alias("start"), "answers", "alarm")


# ---- joins, aggregates, windows, functions ------------------------------------------------------


@query("shuffle_hash_join", f"SELECT s.object_id, count(*) AS n, round(max(x_0 - lo_0), 6) AS widest FROM ({weighted('user_weeks')}) s JOIN ({WEEKS}) b ON s.object_id = b.object_id GROUP BY 1")
def _(spark, d):
    u = fixtures.user_weeks(spark, d)
    joined = u.samples.join(u.objects.hint("shuffle_hash"), "object_id")
    return joined.groupBy("object_id").agg(F.count("*").alias("n"), F.round(F.max(F.col("x_0") - F.col("lo_0")), 6).alias("widest"))


@query("setter_sides", f"SELECT bit_or(orthant)::BIGINT AS sides, bit_count(bit_or(1 << orthant))::BIGINT AS orthants, count(*) AS setters FROM ({band_of(DAYS, MIDDLE, 2)})")
def _(spark, d):
    s = S.corner_band(G.shadows(G.with_query(fixtures.user_days(spark, d).objects, 2, MIDDLE), 2), 2, 2)
    return s.agg(F.bit_or(F.col("orthant").cast("long")).alias("sides"), F.bit_count(F.bit_or(F.expr("shiftleft(1, int(orthant))"))).cast("long").alias("orthants"), F.count("*").alias("setters"))


@query("daily_change", """
  WITH m AS (SELECT user_id, ts::DATE AS day, round(min(value), 4)::DOUBLE AS low FROM events GROUP BY ALL)
  SELECT user_id, day, round(low - lag(low) OVER w, 4) AS since, round(lead(low) OVER w - low, 4) AS until FROM m WINDOW w AS (PARTITION BY user_id ORDER BY day)""")
def _(spark, d):
    low = io.load(spark, d, "events").groupBy("user_id", F.col("ts").cast("date").alias("day")).agg(F.round(F.min("value"), 4).alias("low"))
    w = Window.partitionBy("user_id").orderBy("day")
    return low.select("user_id", "day", F.round(F.col("low") - F.lag("low").over(w), 4).alias("since"), F.round(F.lead("low").over(w) - F.col("low"), 4).alias("until"))


@query("scalar_map", f"SELECT object_id, round(lo_0 * 2, 6) AS lo, round(hi_0 * 2, 6) AS hi, 2::BIGINT AS n FROM ({PARTS})")
def _(spark, d):
    ends = F.map_from_arrays(F.array(F.lit("lo"), F.lit("hi")), F.array("lo_0", "hi_0"))
    twice = F.transform_values(ends, lambda k, v: v * 2)
    rows = fixtures.parts(spark, d).objects.select("object_id", twice.alias("m"))
    return rows.select("object_id", F.round(F.col("m")["lo"], 6).alias("lo"), F.round(F.col("m")["hi"], 6).alias("hi"), F.size(F.map_keys("m")).cast("long").alias("n"))


@pandas_udf(DoubleType())
def weighted_mean(x: pd.Series, w: pd.Series) -> float:
    """The mean of positions as an aggregate in pandas; the engine's own is a sum of products."""
    return float((x * w).sum() / w.sum())


@query("pandas_aggregate", f"SELECT object_id, round(sum(w * x_0) / sum(w), 4) AS mean_0 FROM ({fixtures.SQL['order_zones']}) GROUP BY object_id")
def _(spark, d):
    return fixtures.order_zones(spark, d).samples.groupBy("object_id").agg(F.round(weighted_mean("x_0", "w"), 4).alias("mean_0"))


@query("approx_counts", "SELECT event_type, count(DISTINCT user_id) AS users, true AS close FROM events GROUP BY event_type")
def _(spark, d):
    n = io.load(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.01).alias("about"))
    return n.select("event_type", "users", (F.abs(F.col("users") - F.col("about")) <= 0.05 * F.col("users") + 1).alias("close"))


@query("margin_histogram", f"SELECT least(3, floor((x_0 - lo_0) / (hi_0 - lo_0) * 4))::BIGINT AS bin, count(*) AS n FROM ({weighted('user_weeks')}) s JOIN ({WEEKS}) b USING (object_id) WHERE hi_0 > lo_0 GROUP BY 1")
def _(spark, d):
    """The margin of the first dimension over all objects, as the masses that ``exprs.histogram_cdf`` takes."""
    u = fixtures.user_weeks(spark, d)
    at = u.samples.join(u.objects.select("object_id", "lo_0", "hi_0"), "object_id").filter("hi_0 > lo_0")
    place = F.least(F.lit(3), F.floor((F.col("x_0") - F.col("lo_0")) / (F.col("hi_0") - F.col("lo_0")) * 4)).cast("long")
    return at.groupBy(place.alias("bin")).agg(F.count("*").alias("n"))


@query("sample_moments", f"""
  WITH s AS ({fixtures.SQL['user_weeks']}), m AS (SELECT avg(x_0) AS m, stddev_pop(x_0) AS sd FROM s)
  SELECT round(corr(x_0, x_1), 6) AS corr, round(stddev_samp(x_0), 4) AS sd, round(avg(power((x_0 - m) / m.sd, 3)), 4) AS skew FROM s CROSS JOIN m""")
def _(spark, d):
    s = fixtures.user_weeks(spark, d).samples
    return s.agg(F.round(F.corr("x_0", "x_1"), 6).alias("corr"), F.round(F.stddev_samp("x_0"), 4).alias("sd"), F.round(F.skewness("x_0"), 4).alias("skew"))


@query("rank_kinds", f"""
  SELECT nation, object_id, row_number() OVER (PARTITION BY nation ORDER BY hi_0, object_id) AS n, dense_rank() OVER (PARTITION BY nation ORDER BY segment) AS segment_rank,
         round(percent_rank() OVER (PARTITION BY nation ORDER BY hi_0, object_id), 6) AS share FROM ({CUSTOMERS})""")
def _(spark, d):
    by = Window.partitionBy("nation").orderBy("hi_0", "object_id")
    rank = F.dense_rank().over(Window.partitionBy("nation").orderBy("segment"))
    return fixtures.customers(spark, d).objects.select("nation", "object_id", F.row_number().over(by).cast("long").alias("n"), rank.cast("long").alias("segment_rank"), F.round(F.percent_rank().over(by), 6).alias("share"))


@query("answers_page", f"SELECT object_id, prob FROM ({prob_sql('user_weeks', None, ORIGIN, 0.01)}) ORDER BY prob DESC, object_id LIMIT 5 OFFSET 5")
def _(spark, d):
    found = answer(Q.mono(fixtures.user_weeks(spark, d), ORIGIN, 0.01, prune="spatial")).select("object_id", "prob")
    return found.orderBy(F.desc("prob"), "object_id").offset(5).limit(5)
