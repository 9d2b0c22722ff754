"""SentencePiece encoding and decoding over a trie of distinct marked words.

The distinct words of a batch, each with its leading marks, are sorted, which is the depth-first
order of their trie. Forward states are kept for the path to the current word, so a word only pays
for the characters behind the prefix that it shares with the one before. A word of very many characters (a text without
blanks) is encoded on its own, in slices: what lies before the point that all paths still open have in common is put out.

A unigram vocabulary keeps the best score per prefix (Viterbi). A merge vocabulary cannot be read
off scores: there each prefix has exactly one last piece, the one that ends it and that the merge rules
leave standing next to the last piece of the prefix before it. The forward state is then that piece.
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import by_bytes, release_memory, table
from relsky.llm.words import WordCache, gather, packed

MARK = "▁"
UNIGRAM, BPE = 1, 2
UNKNOWN_PENALTY = 10.0
LONG_WORD = 1 << 14  # characters
SLICE_BYTES = 12 << 20  # text encoded at a time: larger slices share more work between words and need more memory
_MARKED = re.compile(f"{MARK}+[^{MARK}]*|[^{MARK}]+")


class PieceModel:
    """``pieces``: (surface, score, id) of ordinary pieces. ``byte_ids``: ids of the 256 byte pieces,
    or None to use ``unknown_id``. Marks may stand only at the front of a piece."""

    def __init__(self, pieces, kind: int, byte_ids: list[int] | None, unknown_id: int, prefix: bool = True):
        self.id = {p: i for p, _, i in pieces}
        self.score = {p: s for p, s, _ in pieces}
        self.kind, self.byte_ids, self.unknown_id, self.prefix = kind, byte_ids, unknown_id, prefix
        self.kids: list[dict[str, int]] = [{}]
        self.piece_at, self.score_at = [-1], [0.0]
        for p, score, i in pieces:
            node = 0
            for c in p:
                node = self.kids[node].setdefault(c, len(self.kids))
                if node == len(self.kids):
                    self.kids.append({})
                    self.piece_at.append(-1)
                    self.score_at.append(0.0)
            self.piece_at[node], self.score_at[node] = i, score
        self.surface = {i: p for p, i in self.id.items()}
        self.longest = max(map(len, self.id), default=1)
        self.low = min(self.score.values(), default=0.0) - UNKNOWN_PENALTY
        self.side_by_side: dict[int, bool] = {}
        for p in self.id:
            if MARK in p.lstrip(MARK):
                raise ValueError("a piece has a mark behind other characters")
            if kind == BPE and any(c not in self.id for c in p):
                raise ValueError("a piece has a character that is none")
        self.byte_of = {i: b for b, i in enumerate(byte_ids or [])}
        self.text = dict(self.surface) | {i: chr(b) for i, b in self.byte_of.items() if b < 128}

    @classmethod
    def load(cls, path: str) -> PieceModel:
        from sentencepiece import sentencepiece_model_pb2 as proto

        with open(path, "rb") as src:
            model = proto.ModelProto.FromString(src.read())
        normal, unknown, byte = 1, 2, 6
        norm = model.normalizer_spec
        if norm.precompiled_charsmap or norm.remove_extra_whitespaces or not norm.escape_whitespaces:
            raise ValueError("the model normalises texts in a way this encoder does not")
        of = lambda kind: [(p.piece, p.score, i) for i, p in enumerate(model.pieces) if p.type == kind]
        bytes_ = [i for _, _, i in of(byte)] if model.trainer_spec.byte_fallback else None
        return cls(of(normal), model.trainer_spec.model_type, bytes_, of(unknown)[0][2], norm.add_dummy_prefix)

    def marked(self, text: str) -> list[str]:
        """Words with their leading marks; no piece crosses from one to the next."""
        if not text:
            return []
        return _MARKED.findall((MARK if self.prefix else "") + text.replace(" ", MARK))

    def _merge(self, text: str) -> list[str]:
        """The merge rules as such, for short strings: the best-scored neighbours first, from the left."""
        parts = list(text)
        while len(parts) > 1:
            best, at = max(((self.score.get(a + b, -np.inf), -i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False))))
            if best == -np.inf:
                break
            parts[-at : 2 - at] = [parts[-at] + parts[1 - at]]
        return parts

    def _stand(self, left: int, right: int) -> bool:
        if len(self.side_by_side) > 400_000:
            self.side_by_side.clear()
        a, b = self.surface[left], self.surface[right]
        known = self.side_by_side[left << 32 | right] = self._merge(a + b) == [a, b]
        return known

    def _fallback(self, c: str) -> list[int]:
        return [self.byte_ids[b] for b in c.encode("utf-8", "surrogatepass")] if self.byte_ids else [self.unknown_id]

    def encode_words(self, words: list[str]) -> list[list[int]]:
        out: list = [None] * len(words)
        step = self._merge_states if self.kind == BPE else self._best_states
        last, back, state, walks = "", [0], [self._start()], [[]]
        for w in sorted(range(len(words)), key=words.__getitem__):
            word, shared = words[w], 0
            if len(word) > LONG_WORD:
                out[w] = self._encode_long(word, step)
                continue
            for a, b in zip(word, last, strict=False):
                if a != b:
                    break
                shared += 1
            del back[shared + 1 :], state[shared + 1 :], walks[shared + 1 :]
            step(word, back, state, walks)
            last, out[w] = word, self._path(word, back, len(word))
        return out

    def _start(self):
        """The state in front of a word: no last piece, or no score."""
        return -1 if self.kind == BPE else 0.0

    def _path(self, word: str, back: list[int], at: int) -> list[int]:
        found = []
        while at:
            begin = back[at]
            piece = self.id.get(word[begin:at])
            found += reversed(self._fallback(word[begin:at])) if piece is None else [piece]
            at = begin
        found.reverse()
        return found

    def _encode_long(self, word: str, step) -> array:
        """The same states, slice by slice. A later piece begins within the longest piece's length of the end, so
        every path goes through one of those places, and through the last place that their own paths share."""
        out, done, back, state, walks = array("i"), 0, [0], [self._start()], [[]]
        for end in (*range(LONG_WORD, len(word), LONG_WORD), len(word)):
            part = word[done:end]
            step(part, back, state, walks)
            if end == len(word):
                out.extend(self._path(part, back, len(part)))
                return out
            heads = set(range(max(0, len(part) - self.longest), len(part) + 1))
            while len(heads) > 1:
                top = max(heads)
                heads.discard(top)
                heads.add(back[top])
            at = heads.pop()
            out.extend(self._path(part, back, at))
            done += at
            back, state = [max(0, b - at) for b in back[at:]], state[at:]
            walks = [[] for _ in back[1:]] + [[(begin - at, node) for begin, node in walks[-1]]]
        return out

    # Forward states, one per prefix length: back (where its last piece begins), state (its last piece, -1
    # for a character that no piece has; or its score), walks (begin and trie node of every piece under way).

    def _merge_states(self, word, back, state, walks) -> None:
        kids, piece_at, stands = self.kids, self.piece_at, self.side_by_side
        for end in range(len(back), len(word) + 1):
            c, walk, where, what = word[end - 1], [], end - 1, -1
            for begin, node in (*walks[end - 1], (end - 1, 0)):
                node = kids[node].get(c)
                if node is None:
                    continue
                walk.append((begin, node))
                if what < 0:
                    piece, before = piece_at[node], state[begin]
                    if piece >= 0 and (before < 0 or (stands[k] if (k := before << 32 | piece) in stands else self._stand(before, piece))):
                        where, what = begin, piece
            back.append(where)
            state.append(what)
            walks.append(walk)

    def _best_states(self, word, back, state, walks) -> None:
        for end in range(len(back), len(word) + 1):
            c, walk, where, best = word[end - 1], [], end - 1, state[end - 1] + self.low
            for begin, node in (*walks[end - 1], (end - 1, 0)):
                node = self.kids[node].get(c)
                if node is None:
                    continue
                walk.append((begin, node))
                if self.piece_at[node] >= 0 and state[begin] + self.score_at[node] > best:
                    where, best = begin, state[begin] + self.score_at[node]
            back.append(where)
            state.append(best)
            walks.append(walk)

    def decode(self, ids) -> str:
        """The text of the ids. Byte pieces of one character go together; bytes that form none give U+FFFD."""
        try:
            text = "".join(map(self.text.__getitem__, ids))
        except KeyError:
            parts, raw = [], bytearray()
            for i in [*ids, None]:
                if i in self.byte_of:
                    raw.append(self.byte_of[i])
                    continue
                parts.append(raw.decode("utf-8", "replace"))
                raw.clear()
                if i is not None:
                    parts.append(self.surface.get(i, ""))
            text = "".join(parts)
        text = text.replace(MARK, " ")
        return text[1:] if self.prefix and text[:1] == " " else text


@lru_cache(maxsize=2)
def _model(path: str) -> tuple[PieceModel, WordCache]:
    model = PieceModel.load(path)
    return model, WordCache(lambda words: [array("i", x).tobytes() for x in model.encode_words(words)])


def encode_batch(texts: list, path: str) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts one after the other, and where each text ends (with a 0 in front)."""
    model, cache = _model(path)
    numbers: dict[str, int] = {}
    number = numbers.setdefault
    codes, ends = array("i"), np.zeros(len(texts) + 1, dtype=np.int64)
    for i, t in enumerate(texts):
        codes.extend([number(w, len(numbers)) for w in model.marked(t or "")])
        ends[i + 1] = len(codes)
    ids, before = gather(np.frombuffer(codes, np.int32), *packed(cache.get(list(numbers)), np.int32))
    return ids, before[ends]


def encode(docs: DataFrame, model_path: str, id_col="doc_id", text_col="text", slice_bytes: int = SLICE_BYTES) -> DataFrame:
    """Per row: id, ids (array of int), n_tokens and round_trip (decoding gives the text back).

    A null text has no ids, as the empty one; a text that holds the mark character itself is encoded as if it
    were a space, and round_trip is false. Ids are passed on as they are, nulls and repeats included. Texts of any length are
    encoded whole; for a long one without blanks the forward states are held for a slice only. An empty table gives an
    empty result; other columns are dropped, whatever their names.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, _ = _model(model_path)
        for batch in batches:
            for b in by_bytes(batch, "text", slice_bytes):
                texts = b.column("text").to_pylist()
                ids, ends = encode_batch(texts, model_path)
                spans = zip(ends.tolist(), ends[1:].tolist(), texts, strict=False)
                same = [model.decode(ids[x:y].tolist()) == (t or "") for x, y, t in spans]
                lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids))
                yield pa.RecordBatch.from_arrays([b.column("id"), lists, pa.array(np.diff(ends)), pa.array(same)], names=["id", "ids", "n_tokens", "round_trip"])
                del texts, ids, lists
            release_memory()

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, ids array<int>, n_tokens long, round_trip boolean").withColumnRenamed("id", id_col)


def decode(encoded: DataFrame, model_path: str, id_col="doc_id", ids_col="ids") -> DataFrame:
    """Per row: id and text; null ids give the empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, _ = _model(model_path)
        for b in batches:
            texts = [model.decode(x or []) for x in b.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(texts, pa.string())], names=["id", "text"])

    rows = encoded.select(F.col(id_col).cast("long").alias("id"), F.col(ids_col).alias("ids"))
    return rows.mapInArrow(run, "id long, text string").withColumnRenamed("id", id_col)


def op4_sentencepiece(spark, sf_dir) -> DataFrame:
    """Every whole text of ``documents`` encoded and decoded again: doc_id, ids, n_tokens and round_trip. Nulls, empty and long
    texts, repeats and the empty table as in ``encode``."""
    from relsky import _tokenizer_assets

    return encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
