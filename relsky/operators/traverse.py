"""Answering from the index: which nodes must be opened for shadows, and which for answers.

Nodes are rows, so a level is tested at once by a small join; what is read of the data are the leaves that stay open. Leaf
numbers are a partition column of stored data, so closed leaves are never read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relsky.functions import exprs as X
from relsky.operators import index as I
from relsky.operators.regions import bounded, shadows, with_query
from relsky.operators.skyline import corner_band

MOST_NODES = 5_000  # leaves that are named in a partition filter; more are joined
MOST_BAND = 100_000  # shadows carried from wave to wave


@dataclass
class BoxIndex:
    """``data``: objects with node_id; ``nodes``: level, node_id, nlo_i, nhi_i, n_objects, a node's parent one level up being
    node_id / 8."""

    data: DataFrame
    nodes: DataFrame
    d: int
    samples: DataFrame | None = None
    core: DataFrame | None = None
    betas: tuple = field(default=())


def index_of(u, leaf_rows: int = 100_000, how: str = "zorder") -> BoxIndex:
    data, nodes = I.build_index(u.objects, u.d, leaf_rows, how=how)
    return BoxIndex(data, nodes, u.d, u.samples, u.core, u.betas)


def open_index(spark: SparkSession, path: str, d: int, betas=()) -> BoxIndex:
    """An index written by ``io.save``."""
    read = lambda name: spark.read.parquet(f"{path}/{name}")
    return BoxIndex(read("objects"), read("nodes"), d, read("samples"), read("core"), tuple(betas))


def read_leaves(index: BoxIndex, leaves: DataFrame) -> DataFrame:
    """The objects of the leaves ``(node_id)``: a filter on the partition column where they are few, else a join."""
    ids = [r[0] for r in leaves.select("node_id").limit(MOST_NODES + 1).collect()]
    if len(ids) <= MOST_NODES:
        return index.data.filter(F.col("node_id").isin(ids)) if ids else index.data.limit(0)
    return index.data.join(leaves.select("node_id").distinct(), "node_id", "left_semi")


def _covered(nodes: DataFrame, setter: DataFrame, d: int, q, need: int, nearest: bool, own: bool) -> DataFrame:
    """Nodes that at least ``need`` shadows cover: their whole box, or the best corner they could hold. ``own``: shadows cast from
    below the node do not count."""
    lo, hi, point = X.dims("nlo", d), X.dims("nhi", d), X.literals(q)
    s = setter.select(F.col("node_id").alias("s_node"), F.col("orthant").alias("s_orthant"), *(F.col(f"m_{i}") for i in range(d)))
    bits = X.orthant(lo, hi, point, point)
    if nearest:
        corner = [F.when(b == 1, (z + x) / 2).otherwise((z + y) / 2) for b, x, y, z in zip(X.sides(lo, hi, point, point), lo, hi, point, strict=True)]
        lo = hi = corner
    hit = (F.col("bits") == F.col("s_orthant")) & X.in_shadow(lo, hi, X.dims("m", d), F.col("s_orthant"))
    if own:
        hit = hit & (F.expr("s_node div cast(pow(8, level) as bigint)") != F.col("node_id"))
    return nodes.withColumn("bits", bits).join(F.broadcast(s), hit).groupBy("level", "node_id").agg(F.count("*").alias("n")).filter(F.col("n") >= need).select("level", "node_id")


def open_leaves(index: BoxIndex, test, visited: list | None = None) -> DataFrame:
    """The leaves that ``test(nodes) -> covered nodes`` leaves open, from the top level down: children of a covered
    node are not looked at. The nodes looked at are appended to ``visited``."""
    top = index.nodes.agg(F.max("level")).first()[0] or 0
    at = index.nodes.filter(F.col("level") == top)
    for level in range(top, -1, -1):
        if visited is not None:
            visited.append(at.select("level", "node_id", "n_objects"))
        left = at.join(test(at), ["level", "node_id"], "left_anti")
        if level == 0:
            return left
        parents = left.select(F.col("node_id").alias("parent"))
        below = index.nodes.filter(F.col("level") == level - 1)
        at = below.join(parents, F.expr("node_id div 8") == F.col("parent"), "left_semi")


def setters_by_wave(index: BoxIndex, q, own: bool, first: int = 16, edge: str = "open") -> tuple[DataFrame, list[int]]:
    """The shadows to prune with, and the leaves read for them. Leaves are read nearest first, in waves that grow
    fourfold; after each wave those are closed whose best corner enough shadows from elsewhere beat (two within one dataset,
    where the object pruned may be the one that casts the shadow). The band, of bounded size, is carried over."""
    spark, d, need = index.nodes.sparkSession, index.d, 2 if own else 1
    near, opened, setter, wave = I.node_key(d, q), [], None, first
    while True:
        todo = index.nodes.filter("level = 0") if setter is None else open_leaves(index, lambda n, s=setter: _covered(n, s, d, q, need, True, own))
        if opened:
            todo = todo.join(spark.createDataFrame([(x,) for x in opened], "node_id long"), "node_id", "left_anti")
        ids = [r[0] for r in todo.orderBy(near, "node_id").limit(min(wave, MOST_NODES)).select("node_id").collect()]
        if not ids:
            return (setter if setter is not None else _corners(index.data.limit(0), d, q, edge)), opened
        opened += ids
        found = _corners(index.data.filter(F.col("node_id").isin(ids)), d, q, edge)
        band = corner_band(found if setter is None else setter.unionByName(found), d, need)
        away = sum((F.col(f"dist_{i}") for i in range(d)), F.lit(0.0))
        rows = band.orderBy(away, "object_id").limit(MOST_BAND).toArrow()
        setter, wave = (spark.createDataFrame(rows) if rows.num_rows else found.limit(0)), wave * 4


def _corners(objects: DataFrame, d: int, q, edge: str) -> DataFrame:
    return shadows(with_query(objects, d, q), d, edge).join(objects.select("object_id", "node_id"), "object_id")


def answer_leaves(index: BoxIndex, setter: DataFrame, q, own: bool, visited: list | None = None) -> DataFrame:
    """Leaves that are not as a whole in one shadow cast from elsewhere."""
    return open_leaves(index, lambda n: _covered(n, setter, index.d, q, 1, False, own), visited)


def helper_leaves(index: BoxIndex, left: DataFrame) -> DataFrame:
    """Leaves that meet the hull of the reach boxes of ``left``."""
    from relsky.operators.regions import reach_boxes

    d = index.d
    hull = reach_boxes(left, d).agg(*(F.min(f"rlo_{i}").alias(f"a_{i}") for i in range(d)), *(F.max(f"rhi_{i}").alias(f"b_{i}") for i in range(d)))
    meet = X.overlaps(X.dims("nlo", d), X.dims("nhi", d), X.dims("a", d), X.dims("b", d))
    return index.nodes.filter("level = 0").join(F.broadcast(hull), meet).select("node_id")


def page_accesses(index: BoxIndex, visited: list[DataFrame], leaves: DataFrame, page_bytes: int = 4096) -> DataFrame:
    """One row: nodes looked at, leaves read and pages touched, a page a node and as many a leaf as its entries fill."""
    entry = 16 * index.d + 8
    seen = None
    for v in visited:
        seen = v if seen is None else seen.unionByName(v)
    nodes = seen.select("level", "node_id").distinct().agg(F.count("*").alias("nodes"))
    read = index.nodes.filter("level = 0").join(leaves.select("node_id").distinct(), "node_id", "left_semi")
    pages = read.agg(F.count("*").alias("leaves"), F.coalesce(F.sum(F.ceil(F.col("n_objects") * entry / F.lit(page_bytes))), F.lit(0)).cast("long").alias("leaf_pages"))
    return nodes.crossJoin(F.broadcast(pages)).select("nodes", "leaves", (F.col("nodes") + F.col("leaf_pages")).alias("pages"))


def small_band(setter: DataFrame) -> DataFrame:
    return bounded(setter, MOST_BAND)
