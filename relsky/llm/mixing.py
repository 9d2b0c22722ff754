"""Mixing sources to target weights by weighted fair queueing, with DataFrame functions only.

Every copy of a document (its source may be read up to three times over) gets a virtual finish time: the words of its
source up to and including it, in shuffled order, divided by the source's target. The mix is what comes first in
the global order of finish times until the budget, the size of the whole input, is spent.

Both running totals are prefix sums over ranges: words of a source over (source, hash slot), words of the mix over
ranges of finish time. So no task holds a source, and only the one range in which the budget ends is put in order to
find the cut; what is broadcast is that cut, a single row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from relsky.llm.common import saved, table, word_count

WEIGHTS = (5, 2, 1)
MOST_PASSES = 3
RANGES = 1 << 14  # ranges of finish time up to 1; there are as many again behind it


def source_targets(sizes: DataFrame, weights=WEIGHTS, most: int = MOST_PASSES) -> DataFrame:
    """``sizes(src, size)`` -> one row per source with source_size and target.

    Weights repeat over the sources in order of ``src``. The budget is the sum of all sizes; a target above ``most``
    times its source is cut there and the excess is shared again by weight. In order of size over weight the
    sources that are cut come first, so running sums over the (short) source table settle it at once.
    """
    per = sizes.groupBy("src").agg(F.sum("size").alias("source_size"))
    place = F.row_number().over(W.orderBy("src")) - 1
    # fixed values: the weights, in order
    weight = F.element_at(F.array(*map(F.lit, weights)), F.pmod(place, F.lit(len(weights))) + 1).cast("long")
    per = per.withColumn("weight", weight)
    order = W.orderBy(F.col("source_size") / F.col("weight"), "src")
    before = F.coalesce(F.sum(F.lit(most) * F.col("source_size")).over(order.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    per = (
        per.withColumn("left", F.sum("source_size").over(order.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)) - before)
        .withColumn("open", F.sum("weight").over(order.rowsBetween(W.currentRow, W.unboundedFollowing)))
        .withColumn("cut", F.lit(most) * F.col("source_size") * F.col("open") <= F.col("left") * F.col("weight"))
    )
    level = F.first(F.when(~F.col("cut"), F.struct("left", "open")), ignorenulls=True).over(
        order.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    )
    share = (F.col("weight") * F.col("level.left")).cast("double") / F.col("level.open").cast("double")
    return per.withColumn("level", level).select(
        "src",
        "source_size",
        F.when(F.col("cut"), (F.lit(most) * F.col("source_size")).cast("double")).otherwise(share).alias("target"),
    )


def _sized(docs: DataFrame, id_col, text_col, source_col, carried) -> DataFrame:
    """src: a key of the source that is never null and sorts by code point, the null source last. The shuffle is by a
    digest of id and text, so neither null ids nor repeats of one id gather in one slot."""
    source, name = F.col(source_col), F.coalesce(F.col(id_col).cast("string"), F.lit(""))
    return docs.select(
        F.struct(*carried).alias("row"), F.when(source.isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), source)).alias("src"),
        source.alias("source"), F.col(id_col).alias("id"), word_count(F.col(text_col)).alias("size"),
        F.md5(F.concat(name, F.lit(":"), F.md5(F.coalesce(F.col(text_col), F.lit(""))))).alias("shuffle"),
    ).withColumn("slot", F.substring("shuffle", 1, 3))


def _placed(sized: DataFrame, head: DataFrame) -> DataFrame:
    """Adds ends, the running words of the source up to and including the row, and the source's columns of ``head``."""
    within = W.partitionBy("src", "slot").orderBy("shuffle", "id", "size").rowsBetween(W.unboundedPreceding, 0)
    run = sized.withColumn("run", F.sum("size").over(within))
    return run.join(head, ["src", "slot"]).withColumn("ends", F.col("offset") + F.col("run")).drop("run", "offset")


def _copy(number) -> tuple[Column, Column, Column]:
    """Of one copy: its end in its source's queue, its finish time, and the range of that."""
    end = number * F.col("source_size") + F.col("ends")
    finish = end.cast("double") / F.col("target")
    return end, finish, F.least(F.floor(finish * RANGES), F.lit(2 * RANGES)).cast("long")


def _cut(placed: DataFrame, most: int) -> DataFrame:
    """One row: the range in which the budget ends, and the last copy of that range that is in (null: none)."""
    queue = placed.filter("size > 0").withColumn("pass", F.explode(F.sequence(F.lit(0), F.lit(most - 1))))
    end, finish, part = _copy(F.col("pass"))
    queue = queue.select("src", "size", end.alias("end"), finish.alias("finish"), part.alias("part"), (F.col("pass") == 0).alias("first"))
    load = queue.groupBy("part").agg(F.sum("size").alias("load"), F.sum(F.when(F.col("first"), F.col("size")).otherwise(0)).alias("own"))
    line = W.orderBy("part")
    load = load.select(
        "part", F.coalesce(F.sum("load").over(line.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"),
        F.sum("load").over(line.rowsBetween(W.unboundedPreceding, 0)).alias("after"),
        F.sum("own").over(line.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("budget"),
    )
    edge = load.filter((F.col("before") < F.col("budget")) & (F.col("after") >= F.col("budget")))
    spent = F.col("before") + F.sum("size").over(W.orderBy("finish", "src", "end").rowsBetween(W.unboundedPreceding, 0))
    inside = queue.join(F.broadcast(edge), "part").withColumn("spent", spent).filter(2 * F.col("spent") - F.col("size") <= 2 * F.col("budget"))
    last = inside.agg(F.max(F.struct("finish", "src", "end")).alias("last"))
    return edge.agg(F.max("part").alias("edge")).crossJoin(F.broadcast(last))


def _is_in(number) -> Column:
    end, finish, part = _copy(number)
    here = F.struct(finish.alias("finish"), F.col("src").alias("src"), end.alias("end"))
    return F.coalesce((F.col("size") > 0) & ((part < F.col("edge")) | (part == F.col("edge")) & (here <= F.col("last"))), F.lit(False))


def mix_plan(
    docs: DataFrame, id_col="doc_id", text_col="text", source_col="source", weights=WEIGHTS, most=MOST_PASSES, carry=None
) -> DataFrame:
    """Per row of ``docs``: ``row`` (a struct of the columns in ``carry``, by default all), source, src, size, source_size, target,
    ends (running words of the source, this row included) and copies (0 to ``most``).

    Copies are taken in order of finish time, then source, while the budget lasts; the one at which it ends is taken if at
    least half of it fits. So a source is off its target by about one document. Size is the number of words
    (null text: 0; empty documents are never taken), whatever the length of the text. A null source is a source of its
    own; null ids and rows that repeat an id are queued each by its own text, and rows equal in both one after the
    other. An empty table gives an empty plan. Other columns, whatever their names, are only carried. The order is
    a digest, so reruns agree.
    """
    light = _sized(docs, id_col, text_col, source_col, [F.lit(0).alias("none")] if carry is None else carry)
    slots = saved(light.groupBy("src", "slot").agg(F.sum("size").alias("size")), "slots")
    before = W.partitionBy("src").orderBy("slot").rowsBetween(W.unboundedPreceding, -1)
    offsets = slots.select("src", "slot", F.coalesce(F.sum("size").over(before), F.lit(0)).alias("offset"))
    head = offsets.join(source_targets(slots, weights, most), "src")
    placed = saved(_placed(light, head), "queue")
    cut = saved(_cut(placed, most), "cut")
    if carry is None:
        placed = _placed(_sized(docs, id_col, text_col, source_col, docs.columns), head)
    copies = sum((_is_in(F.lit(e)).cast("int") for e in range(most)), F.lit(0))
    return placed.crossJoin(F.broadcast(cut)).select("row", "source", "src", "size", "source_size", "target", "ends", copies.alias("copies"))


def mix(docs: DataFrame, ordered: bool = True, **options) -> DataFrame:
    """The mixed rows, repeats as rows of their own, with the columns of ``docs`` and, when
    ``ordered``, range-sorted by virtual finish time (ties: source, then place in the source)."""
    plan = mix_plan(docs, **options).filter("copies > 0")
    copies = plan.select("*", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("pass"))
    if not ordered:
        return copies.select("row.*")
    end, finish, _ = _copy(F.col("pass"))
    return copies.orderBy(finish, "src", end).select("row.*")


def op3_source_mix(spark, sf_dir) -> DataFrame:
    """``documents`` mixed whole: doc_id, size, source_size, target and taken words per row. Nulls, empty and long texts,
    repeated ids and the empty table as in ``mix_plan``."""
    plan = mix_plan(table(spark, sf_dir, "documents"), carry=["doc_id"])
    return plan.select("row.doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


OP3_SQL = """
WITH sized AS (
  SELECT doc_id, source, md5(coalesce(CAST(doc_id AS VARCHAR), '') || ':' || md5(coalesce(text, ''))) AS shuffle,
         CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size
  FROM documents),
per AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
weighted AS (
  SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight
  FROM per),
levels AS (
  SELECT *, sum(source_size) OVER () - coalesce(sum(3 * source_size) OVER (
           ORDER BY source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest,
         sum(weight) OVER (ORDER BY source_size / weight, source NULLS LAST
                           ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open
  FROM weighted),
capped AS (SELECT *, 3 * source_size * open <= rest * weight AS cut FROM levels),
level AS (SELECT rest AS l_rest, open AS l_open FROM capped WHERE NOT cut
          ORDER BY source_size / weight, source NULLS LAST LIMIT 1),
targets AS (
  SELECT source, source_size,
         CASE WHEN cut THEN CAST(3 * source_size AS DOUBLE)
              ELSE CAST(weight * l_rest AS DOUBLE) / CAST(l_open AS DOUBLE) END AS target
  FROM capped LEFT JOIN level ON TRUE),
placed AS (
  SELECT row_number() OVER () AS k, doc_id, s.source, size, source_size, target,
         sum(size) OVER (PARTITION BY s.source ORDER BY shuffle, doc_id, size ROWS UNBOUNDED PRECEDING) AS ends
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source),
queue AS (
  SELECT k, size, source, CAST(pass * source_size + ends AS BIGINT) AS till,
         CAST(pass * source_size + ends AS DOUBLE) / target AS finish
  FROM placed CROSS JOIN range(3) p(pass) WHERE size > 0),
spent AS (SELECT k, size, sum(size) OVER (ORDER BY finish, source NULLS LAST, till ROWS UNBOUNDED PRECEDING) AS spent FROM queue),
taken AS (SELECT k, sum(size) AS taken FROM spent WHERE 2 * spent - size <= 2 * (SELECT sum(size) FROM sized) GROUP BY k)
SELECT doc_id, size, source_size, target, CAST(coalesce(taken, 0) AS BIGINT) AS taken FROM placed LEFT JOIN taken USING (k)
"""
