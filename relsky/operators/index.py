"""A clustered box index: tiles of neighbouring objects and a table of their bounding boxes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.functions import exprs as X


TASK_ROWS = 100_000  # objects of leaves that one task writes


def fanout(d: int, page_bytes: int = 4096) -> int:
    """Entries of a page: two doubles per dimension and an id."""
    return page_bytes // (16 * d + 8)


def grid_tiles(objects: DataFrame, d: int, origin, width) -> DataFrame:
    """Fixed tiles of the centres: node_id from cell numbers of 20 bits per dimension, for reproducible node tables."""
    cell = [F.floor(((F.col(f"lo_{i}") + F.col(f"hi_{i}")) / 2 - F.lit(float(origin[i]))) / F.lit(float(width[i]))).cast("long") for i in range(d)]
    key = cell[0]
    for c in cell[1:]:
        key = key * F.lit(1 << 20) + c
    return objects.withColumn("node_id", key)


def node_table(tiled: DataFrame, d: int, level: int = 0) -> DataFrame:
    return tiled.groupBy("node_id").agg(
        *(F.min(f"lo_{i}").alias(f"nlo_{i}") for i in range(d)), *(F.max(f"hi_{i}").alias(f"nhi_{i}") for i in range(d)), F.count("*").alias("n_objects")
    ).withColumn("level", F.lit(level))


def build_index(objects: DataFrame, d: int, leaf_rows: int = 100_000, bits: int = 10, how: str = "zorder") -> tuple[DataFrame, DataFrame]:
    """Objects with node_id, and the node table with its upper levels; see ``leaf_tiles``."""
    data, width = leaf_tiles(objects, d, leaf_rows, bits, how)
    return data, upper_levels(node_table(data, d), d, width)


def leaf_tiles(objects: DataFrame, d: int, leaf_rows: int = 100_000, bits: int = 10, how: str = "zorder") -> tuple[DataFrame, int]:
    """Objects with node_id, range-dealt in the order of their leaves, and the number of bits of a leaf's number.

    how: 'zorder' or 'hilbert' (two dimensions) cut a space-filling curve of the centres into cells of equal length, 'str' cuts
    at the quantiles of the centres, one dimension after the other. Eight neighbouring nodes have one parent.
    """
    ends = objects.agg(*(F.min(f"lo_{i}").alias(f"a{i}") for i in range(d)), *(F.max(f"hi_{i}").alias(f"b{i}") for i in range(d)), F.count("*").alias("n")).first()
    middle = [(F.col(f"lo_{i}") + F.col(f"hi_{i}")) / 2 for i in range(d)]
    leaves = max(1, -(-ends["n"] // leaf_rows))
    if how == "str":
        side = max(1, round(leaves ** (1 / d)))
        cuts = objects.select(*(m.alias(f"c_{i}") for i, m in enumerate(middle))).approxQuantile([f"c_{i}" for i in range(d)], [k / side for k in range(1, side)], 0.001) if side > 1 and ends["n"] else [[]] * d
        curve = F.lit(0).cast("long")
        for m, c in zip(middle, cuts, strict=True):
            curve = curve * side + sum(((m >= F.lit(x)).cast("long") for x in c), F.lit(0).cast("long"))
        drop, width = 0, max(1, (side**d - 1).bit_length())
    else:
        cells = [F.least(F.lit((1 << bits) - 1), F.floor((m - F.lit(ends[f"a{i}"])) / F.lit(max((ends[f"b{i}"] or 0) - (ends[f"a{i}"] or 0), 1e-12)) * (1 << bits))) for i, m in enumerate(middle)]
        if how == "hilbert":
            from relsky.functions.sqlface import hilbert_key

            if d != 2:
                raise ValueError("the Hilbert curve is there for two dimensions")
            curve = F.shiftright(hilbert_key(F.shiftleft(cells[0].cast("long"), 30 - bits), F.shiftleft(cells[1].cast("long"), 30 - bits)), 2 * (30 - bits))
        elif how == "zorder":
            curve = X.morton_key(cells, bits)
        else:
            raise ValueError("how is 'zorder', 'hilbert' or 'str'")
        drop = max(0, bits * d - max(1, (leaves - 1).bit_length() + 2))
        width = bits * d - drop
    keyed = objects.withColumn("curve", curve)
    # neighbouring leaves share a task where they are small
    tasks = max(min(leaves, int(objects.sparkSession.conf.get("spark.sql.shuffle.partitions"))), -(-ends["n"] // TASK_ROWS))
    return keyed.withColumn("node_id", F.shiftright("curve", drop)).repartitionByRange(tasks, "curve").sortWithinPartitions("curve").drop("curve"), width


def upper_levels(leaves: DataFrame, d: int, width: int) -> DataFrame:
    """The leaves and, as long as their numbers of ``width`` bits allow, up to four levels above them."""
    every, level = leaves, 0
    while level < 4 and width > 3 * (level + 1):
        level += 1
        up = leaves.withColumn("node_id", F.shiftright("node_id", 3 * level)).groupBy("node_id").agg(
            *(F.min(f"nlo_{i}").alias(f"nlo_{i}") for i in range(d)), *(F.max(f"nhi_{i}").alias(f"nhi_{i}") for i in range(d)), F.sum("n_objects").alias("n_objects")
        ).withColumn("level", F.lit(level))
        every = every.unionByName(up)
    return every


def node_key(d: int, q, half: bool = False):
    """L1 distance of the nearest point of a node, halved for shadow sources."""
    parts = [F.greatest(F.lit(0.0), F.col(f"nlo_{i}") - F.lit(float(q[i])), F.lit(float(q[i])) - F.col(f"nhi_{i}")) for i in range(d)]
    total = sum(parts, F.lit(0.0))
    return total / 2 if half else total


def open_answer_nodes(nodes: DataFrame, setter: DataFrame, d: int, q) -> DataFrame:
    """Nodes with no shadow, cast from another node, over their whole box. ``setter`` carries node_id."""
    return _uncovered(nodes, setter, d, q, 1, nearest=False)


def open_setter_nodes(nodes: DataFrame, setter: DataFrame, d: int, q, own: bool) -> DataFrame:
    """Nodes that may still hold a useful shadow: fewer than two shadows from other nodes (one for
    two datasets) cover the best shadow the node could cast."""
    return _uncovered(nodes, setter, d, q, 2 if own else 1, nearest=True)


def _uncovered(nodes: DataFrame, setter: DataFrame, d: int, q, need: int, nearest: bool) -> DataFrame:
    lo, hi = X.dims("nlo", d), X.dims("nhi", d)
    point = X.literals(q)
    bits = X.orthant(lo, hi, point, point)
    s = F.broadcast(setter.select(F.col("node_id").alias("s_node"), F.col("orthant").alias("s_orthant"), *(F.col(f"m_{i}") for i in range(d))))
    if nearest:  # the half-way corner of the node's nearest point
        sides = X.sides(lo, hi, point, point)
        corner = [F.when(b == 1, (z + x) / 2).otherwise((z + y) / 2) for b, x, y, z in zip(sides, lo, hi, point, strict=True)]
        inside = X.in_shadow(corner, corner, X.dims("m", d), F.col("s_orthant"))
    else:
        inside = X.in_shadow(lo, hi, X.dims("m", d), F.col("s_orthant"))
    hits = nodes.withColumn("bits", bits).join(s, (F.col("bits") == F.col("s_orthant")) & (F.col("s_node") != F.col("node_id")) & inside)
    covered = hits.groupBy("node_id").agg(F.countDistinct("s_node", *(f"m_{i}" for i in range(d))).alias("n")).filter(F.col("n") >= need).select("node_id")
    return nodes.join(covered, "node_id", "left_anti")


def index_stats(nodes: DataFrame) -> DataFrame:
    return nodes.groupBy("level").agg(F.count("*").alias("nodes"), F.min("n_objects").alias("least"), F.max("n_objects").alias("most"), F.avg("n_objects").alias("mean"))


def node_core_hull(tiled: DataFrame, core: DataFrame, d: int) -> DataFrame:
    """Per node and beta the bounding box of its core boxes: where a shadow from another node covers it,
    no object of the node can reach a threshold above beta."""
    boxes = core.join(tiled.select("object_id", "node_id"), "object_id")
    return boxes.groupBy("node_id", "beta").agg(*(F.min(f"clo_{i}").alias(f"nlo_{i}") for i in range(d)), *(F.max(f"chi_{i}").alias(f"nhi_{i}") for i in range(d)))


def read_open(data: DataFrame, open_nodes: DataFrame, most: int = 1_000_000) -> DataFrame:
    """The objects of the open nodes. On data stored by node_id the small side prunes the folders that are read."""
    from relsky.operators.regions import bounded

    return data.join(F.broadcast(bounded(open_nodes.select("node_id"), most)), "node_id", "left_semi")


def append_objects(spark, path: str, new: DataFrame, d: int) -> None:
    """Adds objects to a saved index as leaves of their own, numbered after those that are there."""
    stored = spark.read.parquet(f"{path}/nodes")
    first = (stored.agg(F.max("node_id")).first()[0] or 0) + 1
    data, nodes = build_index(new, d)
    data.withColumn("node_id", F.col("node_id") + first).write.mode("append").partitionBy("node_id").parquet(f"{path}/objects")
    nodes.withColumn("node_id", F.col("node_id") + first).select(*stored.columns).write.mode("append").parquet(f"{path}/nodes")


def compact(spark, path: str, to: str, d: int, leaf_rows: int = 100_000, how: str = "zorder") -> None:
    """A saved index with all that was appended to it, written anew below ``to`` with full leaves; the old one stays."""
    data, nodes = build_index(spark.read.parquet(f"{path}/objects").drop("node_id"), d, leaf_rows, how=how)
    data.write.partitionBy("node_id").parquet(f"{to}/objects")
    nodes.write.parquet(f"{to}/nodes")


def best_first(tiled: DataFrame, d: int, q, most: int | None = None) -> tuple[list[int], set[int]]:
    """The baseline that opens one node after the other, nearest first, and leaves out those whose best shadow
    a corner found so far beats. -> (node ids in the order they were opened, ids of the corners that stay).

    Runs on the driver; it is there to count accesses, not to answer queries. A corner that another one of its node and orthant
    beats would come later and be beaten, so only each node's skyline comes to the driver, equal corners as one row. ``most``:
    refused beyond so many of these, or nodes.
    """
    import heapq

    import numpy as np

    from relsky.operators.regions import bounded, shadows, with_query
    from relsky.operators.skyline import skyband

    limited = lambda x: x if most is None else bounded(x, most)
    dist = [f"dist_{i}" for i in range(d)]
    cast = shadows(with_query(tiled, d, q), d).select("object_id", "orthant", *dist).join(tiled.select("object_id", "node_id"), "object_id")
    corners = cast.groupBy("node_id", "orthant", *dist).agg(F.min("object_id").alias("object_id"), F.collect_list("object_id").alias("ids"))
    edge = skyband(corners.select("node_id", "orthant", *dist, "object_id"), dist, 1, ["node_id", "orthant"])
    held: dict[int, list] = {}
    for r in limited(corners.join(edge.select("object_id"), "object_id", "left_semi")).collect():
        held.setdefault(r["node_id"], []).append((r["orthant"], np.array([r[c] for c in dist]), r["ids"]))
    heap, place = [], 0  # of equal distances corners come first: they may close a node
    for r in limited(node_table(tiled, d)).collect():
        near, bits = np.zeros(d), 0
        for i in range(d):
            lo, hi = r[f"nlo_{i}"], r[f"nhi_{i}"]
            if q[i] < lo:
                near[i], bits = (lo - q[i]) / 2, None if bits is None else bits | 1 << i
            elif hi < q[i]:
                near[i] = (q[i] - hi) / 2
            else:
                bits = None  # on no side: it may hold shadows of several orthants and is always opened
        heap.append((round(float(near.sum()), 9), 1, place, bits, near, r["node_id"], None))
        place += 1
    heapq.heapify(heap)
    opened, corners, kept = [], {}, set()
    while heap:
        *_, bits, near, node, ids = heapq.heappop(heap)
        if bits is not None and any((c <= near).all() and (c < near).any() for c in corners.get(bits, [])):
            continue
        if ids is not None:
            corners.setdefault(bits, []).append(near)
            kept.update(ids)
            continue
        opened.append(node)
        for bits, away, ids in held.get(node, []):
            heapq.heappush(heap, (round(float(away.sum()), 9), 0, place, bits, away, node, ids))
            place += 1
    return opened, kept


def needed_nodes(nodes: DataFrame, corners: DataFrame, d: int, q) -> DataFrame:
    """The nodes no method can leave closed: those on no side of the query, and those whose nearest corner no
    corner of ``corners`` (the final global skyline) beats."""
    lo, hi, point = X.dims("nlo", d), X.dims("nhi", d), X.literals(q)
    near = [F.greatest(x - z, z - y) / 2 for x, y, z in zip(lo, hi, point, strict=True)]
    c = F.broadcast(corners.select(F.col("orthant").alias("c_orthant"), *(F.col(f"dist_{i}").alias(f"c_{i}") for i in range(d))))
    beaten = (F.col("bits") == F.col("c_orthant")) & X.dominates(X.dims("c", d), near)
    return nodes.withColumn("bits", X.orthant(lo, hi, point, point)).join(c, beaten, "left_anti").drop("bits")
