"""A training-corpus pipeline over ``documents``: five stages, each reading what the one before wrote."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relsky.llm import exact_dedup, language_id, mixing, pieces
from relsky.llm.common import discard, made, saved, table
from relsky.llm.components import connected_components
from relsky.llm.similar_sets import set_links
from relsky.llm.simhash import proposed_links

SHINGLE_WORDS = 5
SLICE_BYTES = 4 << 20  # of text encoded at a time: the executors are full of the stages before


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents whose language cannot be determined: null texts and texts without a letter.
    The classifier learns from a bounded sample of the labelled rows of ``docs``; their label is no input of it. Ids play no part
    beyond the choice of that sample, rows that repeat are judged one by one, texts are read whole, an empty table stays
    empty, and all columns stay as they are, whatever their names."""
    model = language_id.KernelClassifier(language_id.training_rows(docs))
    aside = {c: f"__{c}" for c in ("lang_pred", "score") if c in docs.columns}
    found = language_id.predict(docs.withColumnsRenamed(aside), model).filter(F.col("lang_pred") != language_id.UNDETERMINED)
    return found.drop("lang_pred", "score").withColumnsRenamed({v: k for k, v in aside.items()}).select(*docs.columns)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row per distinct text, the one with the largest doc_id. A null text equals an empty one, null ids lose against any
    other, of rows with one id and text one stays; whole texts are compared, an empty table stays empty."""
    return exact_dedup.drop_exact_duplicates(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (Jaccard similarity 0.8 or more of the sets of five-word shingles, exact),
    the row with the smallest doc_id. SimHash fingerprints that collide in a covering table propose links, which count if the
    sets bear them out; the search over the sets finds the pairs whose fingerprints are further apart. Rows without a doc_id are in no group and stay. A row is its doc_id and text:
    different texts that share a doc_id are judged apart, equal rows are one (exact_dedup has left one). Texts without a word,
    null ones included, are alike. Whole texts are compared, an empty table stays empty, other columns are not read."""
    rows = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("node")).filter("doc_id is not null")
    close = proposed_links(rows, SHINGLE_WORDS, id_col="node")
    parts = connected_components(set_links(rows, SHINGLE_WORDS, proposed=close))
    members = saved(rows.select("doc_id", "node").join(parts, "node").distinct(), "members")
    first = members.groupBy("component").agg(F.min(F.struct("doc_id", "node")).alias("first"))
    gone = members.join(first, "component").filter("node <> first.node").select(F.col("doc_id").alias("gone_id"), F.col("node").alias("gone"))
    at = (docs.doc_id == F.col("gone_id")) & (F.xxhash64(docs.doc_id, docs.text) == F.col("gone"))
    return docs.join(gone, at, "left_anti")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix to target weights, in order of virtual finish time; a document taken twice is there twice. Documents without
    words are never taken, a null source is one of its own, null and repeated ids are queued by their texts, long
    texts count whole, an empty table stays empty."""
    return mixing.mix(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids, n_tokens and round_trip of every row, repeats and null ids included. A null text has no ids, long texts are
    encoded whole, an empty table stays empty, other columns are dropped."""
    from relsky import _tokenizer_assets

    return pieces.encode(docs, _tokenizer_assets.path("piece_bpe_32k.model"), slice_bytes=SLICE_BYTES)


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_copies),
    ("near_dedup", drop_near_copies),
    ("source_mix", mix_sources),
    ("sentencepiece", encode_pieces),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over ``documents``. What a stage wrote on its way, and its input, go once its result is written."""
    docs, mark = table(spark, sf_dir, "documents"), made()
    for name, stage in STAGES[:-1]:
        docs = saved(stage(spark, docs, sf_dir), name)
        discard(spark, mark)
    return STAGES[-1][1](spark, docs, sf_dir)
