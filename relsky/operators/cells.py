"""Pre-computation: for grid cells of the query space, the shadows and the survivors of any query there."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.operators import prune as P
from relsky.plans.queries import TOLERANCE, Uncertain, refine


def coarse_grid(u: Uncertain, g: int, domain) -> list[list[float]]:
    """Evenly spaced inner cuts per dimension over the stated domain."""
    return [[a + (b - a) * k / g for k in range(1, g)] for a, b in domain]


def quantile_grid(u: Uncertain, g: int, error: float = 0.001) -> list[list[float]]:
    """Inner cuts at the quantiles of the boxes' centres, within ``error`` of their ranks (0: exact, for small data)."""
    shares = [k / g for k in range(1, g)]
    centre = u.objects.select(*(((F.col(f"lo_{i}") + F.col(f"hi_{i}")) / 2).alias(f"c_{i}") for i in range(u.d)))
    return centre.approxQuantile([f"c_{i}" for i in range(u.d)], shares, error)


def exact_grid(u: Uncertain, most: int = 64) -> list[list[float]]:
    """Cuts at every box end; its cells grow with the power of the dimensions, so small data only."""
    if u.d > 2 or u.objects.count() > most:
        raise ValueError("an exact grid is for small data")
    return [sorted({r[0] for r in u.objects.select(f"lo_{i}").union(u.objects.select(f"hi_{i}")).collect()}) for i in range(u.d)]


def cell_of(q, cuts: list[list[float]]) -> list[int]:
    from bisect import bisect_right

    return [bisect_right(c, x) for c, x in zip(cuts, q, strict=True)]


def cell_box(cell: list[int], cuts: list[list[float]]) -> tuple[list[float], list[float]]:
    """The half-open cell; outermost ones are unbounded."""
    edge = [[float("-inf"), *c, float("inf")] for c in cuts]
    return [e[i] for e, i in zip(edge, cell, strict=True)], [e[i + 1] for e, i in zip(edge, cell, strict=True)]


def all_cells(spark, cuts: list[list[float]], most: int = 10_000) -> DataFrame:
    from itertools import product

    n = 1
    for c in cuts:
        n *= len(c) + 1
    if n > most:
        raise ValueError("too many cells; use fewer cuts or a lazy store")
    rows = []
    for cell in product(*(range(len(c) + 1) for c in cuts)):
        low, high = cell_box(list(cell), cuts)
        key = 0
        for x in cell:
            key = key * 100_000 + x
        rows.append((key, *low, *high))
    d = len(cuts)
    names = ["query_id long", *(f"qlo_{i} double" for i in range(d)), *(f"qhi_{i} double" for i in range(d))]
    return spark.createDataFrame(rows, ", ".join(names))


def precompute(a: Uncertain, b: Uncertain | None, cells: DataFrame, edge: str = "closed") -> tuple[DataFrame, DataFrame]:
    """``(cell_id, object_id)`` of setters and of possible survivors: the pruning of a query box that is the cell."""
    from relsky.operators.regions import with_query

    own = b is None
    b = a if own else b
    setter = P.setters(with_query(b.objects, b.d, cells), b.d, own, edge, many=True)
    left = P.survivors(with_query(a.objects, a.d, cells), setter, a.d, own, many=True)
    name = F.col("query_id").alias("cell_id")
    return setter.select(name, "object_id"), left.select(name, "object_id")


def precompute_betas(a: Uncertain, b: Uncertain | None, cells: DataFrame, betas, edge: str = "closed") -> DataFrame:
    """``(cell_id, beta, object_id)``: for each stored beta the objects whose core box is in no shadow of the cell, so a query
    with a threshold above beta needs that list only. The list of beta 0 is the spatial one."""
    from relsky.operators.regions import with_query

    own = b is None
    b = a if own else b
    setter = P.setters(with_query(b.objects, b.d, cells), b.d, own, edge, many=True)
    core = a.core.filter(F.col("beta").isin([float(x) for x in betas]))
    boxes = core.select("object_id", "beta", *(F.col(f"c{p}_{i}").alias(f"{p}_{i}") for p in ("lo", "hi") for i in range(a.d)))
    left = P.survivors(with_query(boxes, a.d, cells), setter, a.d, own, many=True)
    return left.select(F.col("query_id").alias("cell_id"), "beta", "object_id")


def query_cells(a: Uncertain, b: Uncertain | None, stored: tuple[DataFrame, DataFrame], cell_id: int, q, alpha: float, kernel="joint") -> DataFrame:
    """The query with its cell's lists: shadows of the stored setters at the true query point, pruning
    of the stored survivors, refinement against all helpers."""
    from relsky.operators.regions import shadows, with_query

    own = b is None
    b = a if own else b
    ids = [x.filter(F.col("cell_id") == cell_id).select("object_id") for x in stored]
    setter = shadows(with_query(b.objects.join(ids[0], "object_id", "left_semi"), b.d, q), b.d)
    left = P.survivors(with_query(a.objects.join(ids[1], "object_id", "left_semi"), a.d, q), setter, a.d, own)
    found = refine(left, a, b, own, kernel, alpha=alpha, q=q)
    return found.filter(F.col("prob") >= alpha - TOLERANCE).select("query_id", "object_id", "prob")


class CellStore:
    """Lists per cell, computed on first use and kept as Parquet."""

    def __init__(self, spark, path: str, a: Uncertain, b: Uncertain | None, cuts):
        self.spark, self.path, self.a, self.b, self.cuts = spark, path, a, b, cuts
        self.known: set[int] = set()

    def get(self, q) -> tuple[int, tuple[DataFrame, DataFrame]]:
        cell = cell_of(q, self.cuts)
        key = 0
        for x in cell:
            key = key * 100_000 + x
        at = [f"{self.path}/cell={key}/{role}" for role in ("setters", "survivors")]
        if key not in self.known and not all(self._stored(p) for p in at):
            low, high = cell_box(cell, self.cuts)
            d = len(low)
            names = ["query_id long", *(f"qlo_{i} double" for i in range(d)), *(f"qhi_{i} double" for i in range(d))]
            one = self.spark.createDataFrame([(key, *low, *high)], ", ".join(names))
            for df, p in zip(precompute(self.a, self.b, one), at, strict=True):
                df.write.mode("overwrite").parquet(p)
        self.known.add(key)
        return key, tuple(self.spark.read.parquet(p) for p in at)


    def _stored(self, path: str) -> bool:
        """Whether an earlier run, of this process or another, has finished writing the list."""
        jpath = self.spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
        return jpath.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(jpath)


def cell_space(stored: tuple[DataFrame, DataFrame]) -> DataFrame:
    setters, left = (x.groupBy("cell_id").agg(F.count("*").alias(n)) for x, n in zip(stored, ("setters", "survivors"), strict=True))
    return setters.join(left, "cell_id", "full_outer").na.fill(0)


def pack_boxes(boxes: DataFrame, d: int, low: list[float], high: list[float], bits: int) -> DataFrame:
    """``(object_id, packed)``: both ends of every dimension as grid steps of ``bits`` bits, side by side in one
    long. Ends are rounded outwards, so a list restored from it holds every object it should."""
    assert 2 * d * bits <= 62
    packed, most = F.lit(0).cast("long"), (1 << bits) - 1
    for i in range(d):
        step = (high[i] - low[i]) / (1 << bits)
        first = F.floor((F.col(f"lo_{i}") - low[i]) / step)
        last = F.ceil((F.col(f"hi_{i}") - low[i]) / step) - 1
        for at, end in ((2 * i, first), (2 * i + 1, F.greatest(first, last))):
            packed = packed.bitwiseOR(F.shiftleft(F.least(F.greatest(end, F.lit(0)), F.lit(most)).cast("long"), at * bits))
    return boxes.select("object_id", packed.alias("packed"))


def unpack_boxes(packed: DataFrame, d: int, low: list[float], high: list[float], bits: int) -> DataFrame:
    """Boxes that cover the packed ones, for boxes within ``low`` and ``high``."""
    def end(at: int):
        return F.shiftright("packed", at * bits).bitwiseAND(F.lit((1 << bits) - 1).cast("long"))

    step = [(high[i] - low[i]) / (1 << bits) for i in range(d)]
    return packed.select("object_id", *(x for i in range(d) for x in ((low[i] + end(2 * i) * step[i]).alias(f"lo_{i}"), (low[i] + (end(2 * i + 1) + 1) * step[i]).alias(f"hi_{i}"))))


def refine_grid(a: Uncertain, b: Uncertain | None, cells: DataFrame, most_survivors: int, depth: int = 4, edge: str = "closed", most: int = 10_000) -> DataFrame:
    """Bounded cells ``(query_id, qlo_i, qhi_i)``, halved in every dimension as long as more than
    ``most_survivors`` objects survive in them, at most ``depth`` times -> the same columns, level and survivors.

    A part of a cell is numbered ``query_id * 2^d + part``; numbers are unique within a level.
    """
    from relsky.operators.regions import bounded

    d, sides, done, level = a.d, [f"q{s}_{i}" for s in ("lo", "hi") for i in range(a.d)], None, 0
    todo = cells.select("query_id", *sides)
    while True:
        todo = bounded(todo, most)
        counts = precompute(a, b, todo, edge)[1].groupBy(F.col("cell_id").alias("query_id")).agg(F.count("*").alias("survivors"))
        sized = todo.join(counts, "query_id", "left").na.fill(0, ["survivors"]).withColumn("level", F.lit(level).cast("long"))
        split = (F.col("survivors") > most_survivors) if level < depth else F.lit(False)
        kept = sized.filter(~split)
        done = kept if done is None else done.unionByName(kept)
        todo = sized.filter(split)
        if level >= depth or todo.isEmpty():
            return done
        part = F.explode(F.sequence(F.lit(0), F.lit((1 << d) - 1))).alias("part")
        todo = todo.select("*", part)
        cut = {}
        for i in range(d):
            mid, up = (F.col(f"qlo_{i}") + F.col(f"qhi_{i}")) / 2, F.shiftright("part", i).bitwiseAND(1) == 1
            cut |= {f"qlo_{i}": F.when(up, mid).otherwise(F.col(f"qlo_{i}")), f"qhi_{i}": F.when(up, F.col(f"qhi_{i}")).otherwise(mid)}
        todo = todo.withColumns({**cut, "query_id": F.col("query_id") * (1 << d) + F.col("part")}).select("query_id", *sides)
        level += 1
