"""Exact de-duplication by skew-safe combining.

Three merges, each comparing the whole text and not only its digest: within a task (the partial
aggregate), within a salted digest group, and among the salt winners of a digest. A text that a
third of all rows share therefore reaches the last merge as at most ``salts`` rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import saved, table

SALTS = 16


def sha256(text: Column) -> Column:
    return F.unhex(F.sha2(text, 256))


def _texts(docs: DataFrame, text_col: str, digest: Callable[[Column], Column]) -> DataFrame:
    body = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.struct(*docs.columns).alias("row"), body.alias("body")).withColumn("digest", digest(F.col("body")))


def group_winners(docs: DataFrame, id_col: str, text_col: str, salts: int, digest) -> DataFrame:
    """One row per distinct text: digest, body, keep_id (largest id), group_size."""
    base = _texts(docs.select(id_col, text_col), text_col, digest).select(
        "digest", "body", F.col(f"row.{id_col}").alias("id")
    )
    salted = (
        base.groupBy("digest", "body", F.pmod(F.xxhash64("id"), F.lit(salts)).alias("salt"))
        .agg(F.max("id").alias("keep_id"), F.count("*").alias("group_size"))
    )
    return (
        salted.repartition("digest")
        .groupBy("digest", "body")
        .agg(F.max("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size"))
    )


def duplicate_groups(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = SALTS, digest=sha256
) -> DataFrame:
    """Per row of ``docs``: its id, digest, keep_id, group_size and kept.

    Null texts count as empty. Rows whose id repeats are rows of their own: they count in
    group_size, and each that carries the largest id has kept = true. A null id counts in
    group_size and never wins against another id; a group with null ids only has keep_id null and
    kept = true. Texts of any length are compared whole. An empty table gives an empty result. Other columns play no part.
    """
    by_digest = saved(
        group_winners(docs, id_col, text_col, salts, digest)
        .groupBy("digest")
        .agg(F.count("*").alias("texts"), F.max("keep_id").alias("keep_id"), F.max("group_size").alias("group_size")),
        "exact",
    )
    rows = _texts(docs.select(id_col, text_col), text_col, digest)
    out = [F.col(f"row.{id_col}").alias(id_col), "digest", "keep_id", "group_size"]
    clash = by_digest.filter("texts > 1").select("digest")
    if clash.isEmpty():
        found = rows.drop("body").join(by_digest, "digest").select(*out)
    else:  # different texts under one digest: these alone are matched by content as well
        texts = group_winners(docs, id_col, text_col, salts, digest)
        exact = rows.join(texts, ["digest", "body"]).join(clash, "digest", "left_semi").select(*out)
        found = rows.drop("body").join(by_digest.filter("texts = 1"), "digest").select(*out).union(exact)
    return found.withColumn("kept", F.col(id_col).eqNullSafe(F.col("keep_id")))


def drop_exact_duplicates(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = SALTS, digest=sha256
) -> DataFrame:
    """The rows that stay, one per distinct text and with all their columns: the row with the
    largest id (nulls last; of rows with that id, the largest by the remaining columns). A null text
    equals an empty one, texts of any length are compared whole, and an empty table gives an empty result. Columns may have
    any names. The same three merges as above, with the row carried along."""
    others = [c for c in docs.columns if c != text_col]
    body = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(
        F.struct(*others, F.col(text_col).isNull().alias("__null")).alias("row"), body.alias("body"), F.col(id_col).alias("id")
    ).withColumn("digest", digest(F.col("body")))
    rank = F.struct("id", F.to_json("row").alias("all"))
    best = F.max_by("row", "rank").alias("row"), F.max("rank").alias("rank")
    salted = (
        base.withColumn("rank", rank)
        .groupBy("digest", "body", F.pmod(F.xxhash64("id"), F.lit(salts)).alias("salt"))
        .agg(*best)
    )
    kept = salted.repartition("digest").groupBy("digest", "body").agg(best[0])
    text = F.when(~F.col("row.__null"), F.col("body")).alias(text_col)
    return kept.select(*(text if c == text_col else F.col("row")[c].alias(c) for c in docs.columns))


def op8_exact_dedup(spark, sf_dir) -> DataFrame:
    """Every row of ``documents`` with its group of equal texts: doc_id, keep_id, group_size, kept and text_sha256. Nulls, empty
    texts, repeated ids and the empty table as in ``duplicate_groups``."""
    found = duplicate_groups(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


OP8_SQL = """
SELECT doc_id,
       max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
"""
