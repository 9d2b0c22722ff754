"""Language identification with string kernels.

The kernel of two texts counts the distinct character n-grams of one to three characters that both
hold (presence, blended over the lengths), scaled by the sizes of the two sets. Landmark texts of
the training sample span the Nystroem features and one ridge regression per language is fitted on
them. The n-grams are those of the lower-cased code points themselves, three to a 64-bit number, so no two are
confused. A batch of texts is scored by the product of its sparse presence matrix with one weight per n-gram and
language: the landmarks, features and ridge weights multiplied out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from relsky.llm.common import by_bytes, release_memory, table

TRAIN_ROWS = 1600  # labelled rows to learn from, over all languages
TRAIN_BYTES = 1 << 18  # longer texts are not drawn for the training sample, so it has a bound in bytes, too
OVERSAMPLE = 4  # expected candidates per training row before they are ranked
MOST_BROADCAST = 10_000  # languages; with more of them their sizes are joined without a broadcast
LANDMARKS = 160
RIDGE = 1e-3
SHARPNESS = 4.0
UNDETERMINED = "und"
BLOCK = 1 << 19  # characters looked at at a time
ROWS = 128  # texts per matrix product
EDGE = 0x110000  # stands before and behind a text; no code point


def letter_table() -> np.ndarray:
    """For every code point, and the edge, whether it is a letter."""
    out = np.zeros(EDGE + 1, dtype=bool)
    out[:EDGE] = np.fromiter((chr(c).isalpha() for c in range(EDGE)), dtype=bool, count=EDGE)
    return out


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), dtype="<u4")


def gram_set(text: str, letters: np.ndarray) -> tuple[np.ndarray, bool]:
    """Sorted numbers of the distinct n-grams of a text, 21 bits for each character plus one, and whether it has
    a letter. Long texts are read block by block; blocks overlap by two characters."""
    points = np.concatenate([[EDGE], code_points(text), [EDGE]]).astype(np.int64)
    found, any_letter = None, False
    for at in range(0, max(1, len(points) - 2), BLOCK):
        c = points[at : at + BLOCK + 2]
        any_letter = any_letter or bool(letters[c].any())
        one = c + 1
        two = one[:-1] << 21 | one[1:]
        three = two[:-1] << 21 | one[2:]
        new = np.unique(np.concatenate([one, two, three]))
        found = new if found is None else np.union1d(found, new)
    return found, any_letter


class KernelClassifier:
    """Fitted on (text, language) rows; scores texts."""

    def __init__(self, rows: list[tuple[str, str]], landmarks: int = LANDMARKS, ridge: float = RIDGE):
        self.labels = sorted({lang for _, lang in rows})
        if not rows:
            return
        letters = letter_table()
        sets = [gram_set(t, letters)[0] for t, _ in rows]
        picked = np.linspace(0, len(rows) - 1, min(landmarks, len(rows))).astype(int)
        self.grams = np.unique(np.concatenate([sets[i] for i in picked]))
        marks = np.zeros((len(self.grams), len(picked)), dtype=np.float32)
        for j, i in enumerate(picked):
            marks[np.searchsorted(self.grams, sets[i]), j] = 1 / np.sqrt(len(sets[i]))
        kernel = np.concatenate([self.product(sets[a : a + ROWS], marks) for a in range(0, len(sets), ROWS)])
        values, vectors = np.linalg.eigh(kernel[picked])
        ok = values > 1e-6 * values.max()
        root = vectors[:, ok] / np.sqrt(values[ok])
        features = np.column_stack([kernel @ root, np.ones(len(rows))])
        wanted = np.array([[1.0 if lang == x else -1.0 for x in self.labels] for _, lang in rows])
        gram = features.T @ features + ridge * len(rows) * np.diag([1.0] * root.shape[1] + [0.0])
        weights = np.linalg.solve(gram + 1e-12 * np.eye(len(gram)), features.T @ wanted)
        self.bias = weights[-1]
        self.weights = np.concatenate([marks[a : a + 65_536] @ (root @ weights[:-1]) for a in range(0, len(marks), 65_536)])

    def product(self, sets: list[np.ndarray], columns: np.ndarray) -> np.ndarray:
        """The presence matrix of texts (as gram sets), rows scaled by the root of their sizes, times ``columns``."""
        out = np.zeros((len(sets), columns.shape[1]))
        for i, s in enumerate(sets):
            at = np.minimum(np.searchsorted(self.grams, s), len(self.grams) - 1)
            out[i] = columns[at[self.grams[at] == s]].sum(axis=0, dtype=np.float64) / np.sqrt(len(s))
        return out

    def scorer(self):
        """texts -> (labels, scores); a text without a letter is undetermined."""
        if not self.labels:
            return lambda texts: ([UNDETERMINED] * len(texts), [0.0] * len(texts))
        letters = letter_table()

        def score(texts):
            got = [gram_set(t or "", letters) for t in texts]
            raw = SHARPNESS * (self.product([s for s, _ in got], self.weights) + self.bias)
            odds = np.exp(raw - raw.max(axis=1, keepdims=True))
            odds /= odds.sum(axis=1, keepdims=True)
            best = odds.argmax(axis=1)
            fine = [some for _, some in got]
            return (
                [self.labels[b] if ok else UNDETERMINED for b, ok in zip(best.tolist(), fine, strict=True)],
                [float(o) if ok else 0.0 for o, ok in zip(odds.max(axis=1), fine, strict=True)],
            )

        return score


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string")), F.lit(4)) == 2, F.lit(False))


def training_rows(docs: DataFrame, id_col="doc_id", text_col="text", lang_col="lang", most: int = TRAIN_ROWS, longest: int = TRAIN_BYTES) -> list[tuple[str, str]]:
    """Up to ``most`` labelled rows that are not held out and no longer than ``longest`` bytes, evenly over the languages,
    those with the smallest hashes. A threshold on the hash, from the languages' sizes, leaves a few times as many rows as
    are wanted, whatever the size of the table; only those are ranked. Rows equal in id and text count once."""
    drawn = F.pmod(F.xxhash64(id_col, text_col), F.lit(1 << 40)) / F.lit(float(1 << 40))
    known = docs.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & ~held_out(id_col) & F.col(id_col).isNotNull())
    known = known.filter(F.octet_length(text_col) <= longest).select(F.col(id_col).alias("id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), drawn.alias("drawn"))
    sizes = known.groupBy("lang").agg(F.count("*").alias("n"))
    langs = sizes.withColumn("langs", F.count("*").over(W.partitionBy()))
    if len(sizes.limit(MOST_BROADCAST + 1).collect()) <= MOST_BROADCAST:
        langs = F.broadcast(langs)
    each = F.greatest(F.lit(2), F.floor(F.lit(most) / F.col("langs")))
    near = known.join(langs, "lang").filter(F.col("drawn") * F.col("n") <= OVERSAMPLE * each).withColumn("each", each)
    rank = F.row_number().over(W.partitionBy("lang").orderBy("drawn", "id", "text"))
    once = near.dropDuplicates(["lang", "id", "text"]).withColumn("place", rank)
    got = once.filter(F.col("place") <= F.col("each")).select("drawn", "id", "text", "lang").collect()
    return [(r["text"], r["lang"]) for r in sorted(got, key=lambda r: (r["drawn"], r["id"], r["text"], r["lang"]))]


def predict(docs: DataFrame, model: KernelClassifier, id_col="doc_id", text_col="text") -> DataFrame:
    """Adds lang_pred and score to all columns of ``docs``. Null texts and texts without a letter are
    ``und`` with score 0; every other text gets one of the learned languages, whatever its length (very long ones are
    read whole, block by block). Equal texts get equal answers, null and repeated ids play no part. If nothing could be
    learned, all are ``und``; an empty table gives an empty result. Existing columns of those two names are replaced."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    keep = [c for c in docs.columns if c not in ("lang_pred", "score")]
    fields = docs.select(*keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = shared.value.scorer()
        for batch in batches:
            for b in by_bytes(batch, text_col):
                for at in range(0, b.num_rows, ROWS):
                    part = b.slice(at, ROWS)
                    labels, odds = score(part.column(text_col).to_pylist())
                    yield pa.RecordBatch.from_arrays([*part.columns, pa.array(labels, pa.string()), pa.array(odds, pa.float64())], names=[*part.schema.names, "lang_pred", "score"])
        release_memory()

    from pyspark.sql.types import DoubleType, StringType, StructType

    schema = StructType(list(fields.schema.fields)).add("lang_pred", StringType()).add("score", DoubleType())
    return fields.mapInArrow(run, schema)


def op1_language_id(spark, sf_dir) -> DataFrame:
    """The language of every whole text of ``documents``: doc_id, held_out, lang_pred and score. Nulls, empty and long texts,
    repeats and the empty table as in ``predict``."""
    docs = table(spark, sf_dir, "documents")
    model = KernelClassifier(training_rows(docs))
    return predict(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
