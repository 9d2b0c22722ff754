"""Greedy word-piece lengths by a linear longest-match automaton.

The pieces form a trie with two roots, one for the start of a word and one for its continuation.
Each node has a failure link and the number of pieces that following it completes, both computed
once, breadth first; a word is then measured in one pass without cutting it up.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import by_bytes, table
from relsky.llm.words import WordCache, split_words

MARK = "▁"
NOWHERE = -1


class LongestMatch:
    """``heads``: pieces that begin a word; ``tails``: pieces that continue one. A word that they
    cannot cover greedily counts as one unknown piece."""

    def __init__(self, heads, tails):
        self.next: list[dict[str, int]] = [{}, {}]
        whole = set()
        for root, pieces in ((0, heads), (1, tails)):
            for piece in pieces:
                node = root
                for c in piece:
                    node = self.next[node].setdefault(c, len(self.next))
                    if node == len(self.next):
                        self.next.append({})
                if piece:
                    whole.add(node)
        self.fail, self.popped = [NOWHERE] * len(self.next), [0] * len(self.next)
        queue = [0, 1]
        for node in queue:
            for c, child in self.next[node].items():
                queue.append(child)
                if child in whole:
                    self.fail[child], self.popped[child] = 1, 1
                    continue
                to, count = self.fail[node], self.popped[node]
                while to != NOWHERE and c not in self.next[to]:
                    count += self.popped[to]
                    to = self.fail[to]
                if to != NOWHERE:
                    self.fail[child], self.popped[child] = self.next[to][c], count

    def length(self, word: str) -> int:
        if not word:
            return 0
        nodes, fail, popped = self.next, self.fail, self.popped
        at, count = 0, 0
        for c in word:
            while c not in nodes[at]:
                if fail[at] == NOWHERE:
                    return 1
                count += popped[at]
                at = fail[at]
            at = nodes[at][c]
        while at != 1:
            if fail[at] == NOWHERE:
                return 1
            count += popped[at]
            at = fail[at]
        return count


def word_pieces(model_path: str) -> tuple[list[str], list[str]]:
    """Heads and tails from a vocabulary that marks word starts."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_path)
    names = [model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_byte(i) or model.is_unknown(i))]
    return [p[1:] for p in names if p[0] == MARK and p.strip(MARK)], [p for p in names if p[0] != MARK]


@lru_cache(maxsize=2)
def _counter(model_path: str) -> WordCache:
    automaton = LongestMatch(*word_pieces(model_path))
    return WordCache(lambda words: [automaton.length(w) for w in words])


def count_tokens(docs: DataFrame, model_path: str, id_col="doc_id", text_col="text") -> DataFrame:
    """Per row: id, n_words, n_tokens. Words are runs without ASCII white space; a null or empty
    text has none. Ids are passed on as they are, nulls and repeats included. Texts of any length are counted
    whole (a long one is a batch of its own; the automaton reads each character once). An empty table gives an empty
    result; other columns are dropped, whatever their names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(model_path)
        for batch in batches:
            for b in by_bytes(batch, "text"):
                codes, offsets, words = split_words(b.column("text"))
                words = words.to_pylist()
                each = np.array([*counter.get(words), 0], dtype=np.int64)
                some = np.array([*(bool(w) for w in words), False], dtype=np.int64)
                total = [np.concatenate([[0], np.cumsum(x[codes])])[offsets] for x in (some, each)]
                yield pa.RecordBatch.from_arrays([b.column("id"), *(pa.array(np.diff(t)) for t in total)], names=["id", "n_words", "n_tokens"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, n_words long, n_tokens long").withColumnRenamed("id", id_col)


def op7_token_count(spark, sf_dir) -> DataFrame:
    """Words and greedy pieces of every whole text of ``documents``: doc_id, n_words and n_tokens. Nulls, empty and long
    texts, repeats and the empty table as in ``count_tokens``."""
    from relsky import _tokenizer_assets

    return count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
