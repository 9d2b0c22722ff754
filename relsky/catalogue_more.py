"""More named queries: streams, sources, SQL functions, index and cell measures, scalar functions."""

from __future__ import annotations

from pyspark.sql import functions as F

from relsky.catalogue import (
    _ANSWERS, _DOMAIN, _G, _TILED, CUSTOMERS, DAYS, MIDDLE, ORACLES, ORIGIN, PART_Q, PARTS, QUERIES, WEEKS, _left, answer, beats, core_sql, inside,
    prob_sql, quadrature_sql, query, shadow_sql,
)
from relsky.functions import exprs as X
from relsky.functions import sqlface
from relsky.operators import cells as C
from relsky.operators import index as I
from relsky.operators import probability as R
from relsky.operators import reach as H
from relsky.operators import regions as G
from relsky.operators import skyline as S
from relsky.plans import queries as Q
from relsky.plans import workloads as W
from relsky.sources import datagen, fixtures, io, synth
from relsky.streaming import monitor, pipes

__all__ = ["ORACLES", "QUERIES"]
TILE = [25.0, 4.0]

# ---- streams --------------------------------------------------------------------------------


@query("stream_dedup", "SELECT event_id, user_id FROM events")
def _(spark, d):
    rows = pipes.readings(spark, d)
    twice = monitor.distinct_events(rows.union(rows)).select("event_id", "user_id")
    return pipes.drain(twice, pipes.scratch(spark, "dedup"))


@query("stream_stream_join", """
  SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase'
    AND b.ts >= a.ts - INTERVAL 30 MINUTE AND b.ts <= a.ts + INTERVAL 30 MINUTE""")
def _(spark, d):
    a, b = (pipes.readings(spark, d).filter(F.col("event_type") == kind) for kind in ("click", "purchase"))
    return pipes.drain(pipes.interval_join(a, b, 1800), pipes.scratch(spark, "pairs"))


def _step(i, x):
    a, b = _DOMAIN[i]
    return F.least(F.lit(_G - 1), F.greatest(F.lit(0), F.floor((x - a) / ((b - a) / _G)))).cast("long")


@query("stream_cells", f"""
  SELECT event_id, least({_G - 1}, greatest(0, floor(value / {480.0 / _G})))::BIGINT * 100000 + least({_G - 1}, greatest(0, floor(hour / {24.0 / _G})))::BIGINT AS cell_id
  FROM (SELECT *, extract(hour FROM ts) + extract(minute FROM ts) / 60.0::DOUBLE AS hour FROM events)""")
def _(spark, d):
    cells = C.all_cells(spark, C.coarse_grid(None, _G, _DOMAIN)).select(F.col("query_id").alias("cell_id"))
    hour = F.hour("ts") + F.minute("ts") / 60.0
    points = pipes.readings(spark, d).select("event_id", (_step(0, F.col("value")) * 100_000 + _step(1, hour)).alias("cell_id"))
    return pipes.drain(pipes.with_cells(points, cells, ["cell_id"]).select("event_id", "cell_id"), pipes.scratch(spark, "cells"))


@query("stream_last_readings", """
  SELECT user_id, seen, last_sum FROM (
    SELECT user_id, count(*) OVER u AS seen, row_number() OVER (PARTITION BY user_id ORDER BY ts DESC, event_id DESC) AS n,
      round(sum(value) OVER (PARTITION BY user_id ORDER BY ts DESC, event_id DESC ROWS BETWEEN CURRENT ROW AND 2 FOLLOWING), 4) AS last_sum
    FROM events WINDOW u AS (PARTITION BY user_id)) WHERE n = 1""")
def _(spark, d):
    rows = pipes.drain(pipes.last_readings(pipes.readings(spark, d), 3), pipes.scratch(spark, "last"))
    total = F.round(F.aggregate("last_values", F.lit(0.0), lambda acc, v: acc + v), 4)
    return rows.groupBy("user_id").agg(F.max("seen").alias("seen"), F.max_by(total, "seen").alias("last_sum"))


# ---- sources and formats --------------------------------------------------------------------


@query("synth_source", f"SELECT p_partkey, {', '.join(f'round({s}_{i}, 5) AS {s}_{i}' for s in ('lo', 'hi') for i in range(3))} FROM {datagen.objects_sql('range(5000) t(n)', 'n', 'lSrG', 3)} g JOIN part ON p_partkey % 5000 = g.object_id")
def _(spark, d):
    """Every part with a generated box: the one of its key's remainder."""
    synth.register(spark)
    rows = spark.read.format("relsky_synth").option("family", "lSrG").option("n", 5000).load()
    found = io.load(spark, d, "part").join(F.broadcast(rows), F.col("p_partkey") % 5000 == F.col("object_id"))
    return found.select("p_partkey", *(F.round(f"{s}_{i}", 5).alias(f"{s}_{i}") for s in ("lo", "hi") for i in range(3)))


@query("synth_stream", f"SELECT event_id, round(lo_0, 5) AS lo_0, round(hi_1, 5) AS hi_1 FROM {datagen.objects_sql('range(500) t(n)', 'n', 'lUrU', 2)} g JOIN events ON event_id % 500 = g.object_id")
def _(spark, d):
    """Generated boxes as a stream, each joined to the readings whose ids leave its number."""
    synth.register(spark)
    rows = spark.readStream.format("relsky_synth").option("family", "lUrU").option("d", 2).option("n", 500).option("rows", 500).load()
    found = io.load(spark, d, "events").select("event_id").join(rows, F.col("event_id") % 500 == F.col("object_id"))
    return pipes.drain(found.select("event_id", F.round("lo_0", 5).alias("lo_0"), F.round("hi_1", 5).alias("hi_1")), pipes.scratch(spark, "synth"))


def _format(fmt):
    @query(f"format_{fmt}", f"SELECT object_id, round(lo_0, 6) AS lo_0, round(hi_1, 6) AS hi_1 FROM ({PARTS})")
    def _(spark, d):
        at, o = pipes.scratch(spark, fmt), fixtures.parts(spark, d).objects
        io.write_any(o, fmt, at)
        return io.read_any(spark, fmt, at, schema=o.schema).select("object_id", F.round("lo_0", 6).alias("lo_0"), F.round("hi_1", 6).alias("hi_1"))


for _fmt in ("csv", "json", "orc"):
    _format(_fmt)

# ---- index ----------------------------------------------------------------------------------

_NODES = f"SELECT node_id, min(lo_0) AS lo_0, min(lo_1) AS lo_1, max(hi_0) AS hi_0, max(hi_1) AS hi_1 FROM ({_TILED}) GROUP BY node_id"
_SIDE = [f"(CASE WHEN {MIDDLE[i]}::DOUBLE < lo_{i} THEN 1 WHEN hi_{i} < {MIDDLE[i]}::DOUBLE THEN 0 END)" for i in range(2)]
_NEAR = ", ".join(f"greatest(lo_{i} - {MIDDLE[i]}::DOUBLE, {MIDDLE[i]}::DOUBLE - hi_{i}) / 2 AS near_{i}" for i in range(2))
_OPENED = f"""
  WITH n AS (SELECT node_id, {_SIDE[0]} + 2 * {_SIDE[1]} AS bits, {_NEAR} FROM ({_NODES})), s AS ({shadow_sql(DAYS, MIDDLE)})
  SELECT node_id FROM n WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.orthant = n.bits AND {beats(['s.dist_0', 's.dist_1'], ['n.near_0', 'n.near_1'])})"""


def _tiles(spark, d):
    return I.grid_tiles(fixtures.user_days(spark, d).objects, 2, ORIGIN, TILE)


@query("best_first_nodes", _OPENED)
def _(spark, d):
    opened, _ids = I.best_first(_tiles(spark, d), 2, MIDDLE)
    return spark.createDataFrame([(n,) for n in opened], "node_id long")


@query("needed_nodes", _OPENED)
def _(spark, d):
    tiled = _tiles(spark, d)
    corners = S.corner_band(G.shadows(G.with_query(tiled, 2, MIDDLE), 2), 2, 1)
    return I.needed_nodes(I.node_table(tiled, 2), corners, 2, MIDDLE).select("node_id")


@query("index_stats", f"SELECT 0 AS level, count(*) AS nodes, min(n) AS least, max(n) AS most, round(avg(n), 6) AS mean FROM (SELECT node_id, count(*) AS n FROM ({_TILED}) GROUP BY 1)")
def _(spark, d):
    return I.index_stats(I.node_table(_tiles(spark, d), 2)).withColumn("mean", F.round("mean", 6))


@query("node_core_hull", f"SELECT node_id, round(min(clo_0), 6) AS nlo_0, round(max(chi_0), 6) AS nhi_0, round(min(clo_1), 6) AS nlo_1, round(max(chi_1), 6) AS nhi_1 FROM ({core_sql('user_days', 0.4)}) JOIN ({_TILED}) USING (object_id) GROUP BY node_id")
def _(spark, d):
    u = fixtures.user_days(spark, d)
    hull = I.node_core_hull(I.grid_tiles(u.objects, 2, ORIGIN, TILE), u.core, 2)
    return hull.filter("beta = 0.4").select("node_id", *(F.round(c, 6).alias(c) for c in ("nlo_0", "nhi_0", "nlo_1", "nhi_1")))


@query("open_leaf_objects", f"SELECT object_id FROM ({_TILED}) WHERE node_id IN ({_OPENED.strip()})")
def _(spark, d):
    tiled = _tiles(spark, d)
    corners = S.corner_band(G.shadows(G.with_query(tiled, 2, MIDDLE), 2), 2, 1)
    return I.read_open(tiled, I.needed_nodes(I.node_table(tiled, 2), corners, 2, MIDDLE)).select("object_id")


# ---- averages over queries, margins, errors -------------------------------------------------

_POINTS = f"SELECT object_id AS query_id, (lo_0 + hi_0) / 2 AS q_0, (lo_1 + hi_1) / 2 AS q_1 FROM ({WEEKS}) ORDER BY md5('q:' || object_id) LIMIT 50"
_FRAMED = f"SELECT * FROM ({WEEKS}) CROSS JOIN ({_POINTS})"
_SHADOWS = shadow_sql(_FRAMED, ["q_0", "q_1"]).replace("SELECT object_id,", "SELECT query_id, object_id,", 1)


@query("query_averages", f"""
  WITH s AS ({_SHADOWS}), o AS ({_FRAMED}),
  kept AS (SELECT query_id, object_id FROM o WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.query_id = o.query_id AND s.object_id <> o.object_id AND {inside()})),
  n AS (SELECT q.query_id, count(k.object_id) AS survivors FROM ({_POINTS}) q LEFT JOIN kept k USING (query_id) GROUP BY 1)
  SELECT count(*) AS queries, round(avg(survivors), 4) AS mean, min(survivors) AS least, max(survivors) AS most FROM n""")
def _(spark, d):
    """Survivors averaged over 50 queries from the distribution of the centres."""
    u = fixtures.user_weeks(spark, d)
    qs = W.query_points(u.objects, 2, 50)
    left = Q.candidates(u, u, qs, prune="spatial").groupBy("query_id").agg(F.count("*").alias("survivors"))
    every = qs.select("query_id").join(left, "query_id", "left").na.fill(0)
    return every.agg(F.count("*").alias("queries"), F.round(F.avg("survivors"), 4).alias("mean"), F.min("survivors").alias("least"), F.max("survivors").alias("most"))


def _margin(name, cdf, sql):
    flat = quadrature_sql(PARTS, None, PART_Q, 0.1, 2)
    for i in range(2):
        for x in (f"least({PART_Q[i]}::DOUBLE, 2 * u.x_{i} - {PART_Q[i]}::DOUBLE)", f"greatest({PART_Q[i]}::DOUBLE, 2 * u.x_{i} - {PART_Q[i]}::DOUBLE)"):
            t = f"least(1.0::DOUBLE, greatest(0.0::DOUBLE, ({x} - p.lo_{i}) / (p.hi_{i} - p.lo_{i})))"
            assert t in flat
            flat = flat.replace(t, sql(t))

    @query(name, flat)
    def _(spark, d):
        return answer(Q.mono(fixtures.parts(spark, d), PART_Q, 0.1, prune="spatial", kernel="quadrature", grid=2, cdf=cdf))


_margin("mono_triangular", X.triangular_cdf, lambda t: f"(CASE WHEN {t} < 0.5 THEN 2 * {t} * {t} ELSE 1 - 2 * (1 - {t}) * (1 - {t}) END)")
_margin("mono_histogram", X.histogram_cdf([1.0, 2.0, 1.0]), lambda t: f"(CASE WHEN {t} < 1/3::DOUBLE THEN 0.75 * {t} WHEN {t} < 2/3::DOUBLE THEN 0.25 + 1.5 * ({t} - 1/3::DOUBLE) ELSE 0.75 + 0.75 * ({t} - 2/3::DOUBLE) END)")


# ---- SQL surface ----------------------------------------------------------------------------


@query("sql_function", f"SELECT object_id, lo_0 <= {PART_Q[0]} AND lo_1 <= {PART_Q[1]} AS ahead, lo_0 <= {PART_Q[0]} AND lo_1 <= {PART_Q[1]} AND (lo_0 < {PART_Q[0]} OR lo_1 < {PART_Q[1]}) AS strictly FROM ({PARTS})")
def _(spark, d):
    sqlface.register(spark)
    lo, q = "array(lo_0, lo_1)", f"array({PART_Q[0]}D, {PART_Q[1]}D)"
    return fixtures.parts(spark, d).objects.selectExpr("object_id", f"relsky_dominates({lo}, {q}) AS ahead", f"relsky_dominates_strict({lo}, {q}) AS strictly")


@query("sql_table_function", prob_sql("regions", None, [0.0, 5.0], 0.1))
def _(spark, d):
    sqlface.register(spark)
    rows = fixtures.regions(spark, d).samples.select("object_id", "w", F.array("x_0", "x_1").alias("x"))
    found = spark.sql("SELECT * FROM relsky_mono(TABLE({rows}) WITH SINGLE PARTITION, array(0D, 5D), 0.1D)", rows=rows)
    return found.select(F.lit(0).cast("long").alias("query_id"), "object_id", F.round("prob", 6).alias("prob"))


@query("cogrouped_kernel", prob_sql("user_weeks", None, ORIGIN, 0.1))
def _(spark, d):
    """Refinement dealt to cells: a survivor is a cell of its own here, the samples within the hull of its positions' reach are copied to it."""
    u = fixtures.user_weeks(spark, d)
    left, samples = Q.candidates(u, u, ORIGIN, 0.1, prune="spatial"), Q.written(u.samples, "helpers")
    points = R.object_positions(R.query_points(left, 2), samples, 2)
    points = Q.written(H.hopeful(points, H.histograms(samples, H.spots_of(ORIGIN, 2), 2), io.boxes_of(samples, 2), 2, True, "weak", 0.1, H.spots_of(ORIGIN, 2)).withColumn("cell", F.col("object_id")), "positions")
    ends = [f(g).alias(f"{p}_{i}") for i in range(2) for p, f, g in (("rlo", F.min, F.least(f"q_{i}", 2 * F.col(f"x_{i}") - F.col(f"q_{i}"))), ("rhi", F.max, F.greatest(f"q_{i}", 2 * F.col(f"x_{i}") - F.col(f"q_{i}"))))]
    hulls = Q.written(points.groupBy("cell").agg(*ends, (F.sum("w") / F.max("total")).alias("held")), "hulls")
    helpers = samples.select(F.col("object_id").alias("p_id"), "w", *(F.col(f"x_{i}").alias(f"p_{i}") for i in range(2)))
    reached = X.every(F.col(f"p_{i}").between(F.col(f"rlo_{i}") - 1e-9, F.col(f"rhi_{i}") + 1e-9) for i in range(2))
    helpers = helpers.join(F.broadcast(G.bounded(hulls, R.SMALL)), reached & (F.col("p_id") != F.col("cell"))).select("cell", "p_id", "w", "p_0", "p_1")
    found = sqlface.cogrouped_probabilities(points.select("cell", "object_id", "us", "w", "x_0", "x_1", "q_0", "q_1"), helpers, 2)
    found = found.join(hulls.select(F.col("cell").alias("object_id"), "held"), "object_id").withColumn("prob", F.col("prob") * F.col("held"))
    return found.filter("prob >= 0.1 - 1e-12").select(F.lit(0).cast("long").alias("query_id"), "object_id", F.round("prob", 6).alias("prob"))


# ---- other tables as carriers, grouping, scalar functions -----------------------------------


def _doc_objects(spark, d):
    docs = io.load(spark, d, "documents").filter("doc_id is not null and n_chars is not null and text is not null")
    kind = F.md5(F.concat_ws("|", F.coalesce("source", F.lit("")), F.coalesce("lang", F.lit(""))))
    gaps = F.length("text") - F.length(F.replace("text", F.lit(" ")))
    return io.from_samples(io.samples_of(docs, F.conv(F.substring(kind, 1, 12), 16, 10), F.col("doc_id"), [F.col("n_chars"), gaps]), 2)


fixtures.SQL["doc_kinds"] = (
    "SELECT ('0x' || substr(md5(coalesce(source, '') || '|' || coalesce(lang, '')), 1, 12))::BIGINT AS object_id, doc_id AS sample_id, n_chars::DOUBLE AS x_0, "
    "(length(text) - length(replace(text, ' ', '')))::DOUBLE AS x_1, 1.0::DOUBLE AS w FROM documents WHERE doc_id IS NOT NULL AND n_chars IS NOT NULL AND text IS NOT NULL"
)


@query("docs_mono", prob_sql("doc_kinds", None, [0.0, 0.0], 0.05))
def _(spark, d):
    return answer(Q.mono(_doc_objects(spark, d), ORIGIN, 0.05))


@query("grouping_sets", f"SELECT nation, segment, count(*) AS n FROM ({_ANSWERS}) JOIN ({CUSTOMERS}) USING (object_id) GROUP BY GROUPING SETS ((nation), (segment), ())")
def _(spark, d):
    return _left(spark, d).groupingSets([[F.col("nation")], [F.col("segment")], []], "nation", "segment").agg(F.count("*").alias("n"))


@query("scalar_json", "SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def _(spark, d):
    return io.load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("scalar_array", "SELECT vec_id, round(list_max(embedding)::DOUBLE, 6) AS top, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS positive FROM embeddings")
def _(spark, d):
    e = io.load(spark, d, "embeddings")
    return e.select("vec_id", F.round(F.array_max("embedding").cast("double"), 6).alias("top"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query("scalar_date", "SELECT event_id, date_trunc('week', ts)::DATE AS week, extract(hour FROM ts)::BIGINT AS hour, (ts::DATE - DATE '2024-01-01')::BIGINT AS day FROM events")
def _(spark, d):
    ts = F.col("ts").cast("timestamp_ntz")
    return io.load(spark, d, "events").select("event_id", F.date_trunc("week", ts).cast("date").alias("week"), F.hour(ts).cast("long").alias("hour"), F.datediff(ts.cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("day"))


@query("scalar_string", "SELECT conv_id, count(*) AS turns, sum(length(text))::BIGINT AS chars, count(*) FILTER (starts_with(role, 'u')) AS by_user FROM conversations GROUP BY conv_id")
def _(spark, d):
    return io.load(spark, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), F.sum(F.length("text")).alias("chars"), F.count_if(F.startswith("role", F.lit("u"))).alias("by_user"))


@query("answer_ranks", f"SELECT object_id, rank() OVER (ORDER BY prob DESC)::BIGINT AS place, ntile(4) OVER (ORDER BY prob DESC, object_id)::BIGINT AS quarter FROM ({prob_sql('user_weeks', None, ORIGIN, 0.01)})")
def _(spark, d):
    from pyspark.sql import Window

    found = answer(Q.mono(fixtures.user_weeks(spark, d), ORIGIN, 0.01, prune="spatial"))
    down = Window.orderBy(F.desc("prob"))
    return found.select("object_id", F.rank().over(down).cast("long").alias("place"), F.ntile(4).over(Window.orderBy(F.desc("prob"), "object_id")).cast("long").alias("quarter"))
