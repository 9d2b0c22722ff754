"""Token ids in shard files that are wavelet matrices.

A shard file holds, for each bit of the ids from the highest down, the bits of all tokens after the
stable partitions of the levels above, with a count of ones at every 512 bits. Access, counting and
occurrence lookup take one rank or select per level; nothing is decompressed to answer them.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import SharedFiles, by_bytes, saved, scratch, table
from relsky.llm.words import gather, split_words

MAGIC, STEP = b"WVMX0001", 512
HEAD = struct.Struct("<8sQQBQ")
END_ID = 2
SHARD_TOKENS = 4 << 20


def _filter(values: np.ndarray, mask: bytes, n: int) -> np.ndarray:
    """Values where the packed mask is set; the Arrow kernel works on the bits as they are."""
    bits = pa.BooleanArray.from_buffers(pa.bool_(), n, [None, pa.py_buffer(mask)])
    return pa.array(values).filter(bits).to_numpy()


class WaveletMatrix:
    """Rank, select, access, count and full decoding over one sequence of unsigned ids."""

    def __init__(self, n: int, planes: list[np.ndarray], ranks: list[np.ndarray], zeros: list[int]):
        self.n, self.planes, self.ranks, self.zeros, self.levels = n, planes, ranks, zeros, len(planes)

    @classmethod
    def build(cls, ids: np.ndarray) -> WaveletMatrix:
        n = len(ids)
        levels = max(1, int(ids.max()).bit_length()) if n else 1
        now = ids.astype(np.uint16 if levels <= 16 else np.uint32)
        planes, ranks, zeros = [], [], []
        for level in range(levels - 1, -1, -1):
            packed = np.packbits((now >> level & 1).astype(np.uint8), bitorder="little")
            padded = np.zeros(-(-n // STEP) * (STEP // 8), dtype=np.uint8)
            padded[: len(packed)] = packed
            ones = np.bitwise_count(padded.view(np.uint64)).reshape(-1, STEP // 64).sum(axis=1, dtype=np.int64)
            rank = np.concatenate([[0], np.cumsum(ones)]).astype(np.uint32 if n < 1 << 32 else np.uint64)
            zero = _filter(now, (~packed).tobytes(), n)
            now = np.concatenate([zero, _filter(now, packed.tobytes(), n)])
            planes.append(padded)
            ranks.append(rank)
            zeros.append(len(zero))
        return cls(n, planes, ranks, zeros)

    def _bit(self, level: int, i: int) -> int:
        return int(self.planes[level][i >> 3]) >> (i & 7) & 1

    def _ones(self, level: int, i: int) -> int:
        """Set bits before i."""
        block = i // STEP
        from_, to = block * STEP // 8, i >> 3
        count = int(self.ranks[level][block]) + int(np.bitwise_count(self.planes[level][from_:to]).sum())
        return count + ((int(self.planes[level][to]) & (1 << (i & 7)) - 1).bit_count() if i & 7 else 0)

    def _find(self, level: int, bit: int, k: int) -> int:
        """Place of the k-th (from 0) such bit."""
        low, high = 0, self.n
        while low < high:
            mid = (low + high) // 2
            seen = self._ones(level, mid + 1)
            if (seen if bit else mid + 1 - seen) > k:
                high = mid
            else:
                low = mid + 1
        return low

    def access(self, i: int) -> int:
        value = 0
        for level in range(self.levels):
            bit, ones = self._bit(level, i), self._ones(level, i)
            value = value << 1 | bit
            i = self.zeros[level] + ones if bit else i - ones
        return value

    def _span(self, symbol: int, low: int, high: int) -> tuple[int, int]:
        if symbol >> self.levels:
            return 0, 0
        for level in range(self.levels):
            a, b = self._ones(level, low), self._ones(level, high)
            if symbol >> (self.levels - 1 - level) & 1:
                low, high = self.zeros[level] + a, self.zeros[level] + b
            else:
                low, high = low - a, high - b
        return low, high

    def count(self, symbol: int, low: int = 0, high: int | None = None) -> int:
        """Occurrences of the symbol at positions low <= i < high."""
        a, b = self._span(symbol, low, self.n if high is None else high)
        return b - a

    def select(self, symbol: int, k: int) -> int:
        """Position of the k-th (from 0) occurrence; -1 if there are fewer."""
        a, b = self._span(symbol, 0, self.n)
        if k >= b - a:
            return -1
        i = a + k
        for level in range(self.levels - 1, -1, -1):
            bit = symbol >> (self.levels - 1 - level) & 1
            i = self._find(level, bit, i - self.zeros[level] if bit else i)
        return i

    def decode(self) -> np.ndarray:
        """All ids: the partitions undone from the lowest level up. The last level's order is by
        bit-reversed id, so it is rebuilt from the planes and starts as zeros."""
        now = np.zeros(self.n, dtype=np.uint16 if self.levels <= 16 else np.uint32)
        for level in range(self.levels - 1, -1, -1):
            bit = np.unpackbits(self.planes[level], count=self.n, bitorder="little").view(bool)
            out, z = np.empty_like(now), self.zeros[level]
            out[bit] = now[z:] | now.dtype.type(1 << (self.levels - 1 - level))
            np.logical_not(bit, out=bit)
            out[bit] = now[:z]
            now = out
        return now

    def parts(self) -> Iterator[bytes]:
        for plane, rank, zero in zip(self.planes, self.ranks, self.zeros, strict=True):
            yield struct.pack("<Q", zero)
            yield rank.astype("<u8" if self.n >= 1 << 32 else "<u4").tobytes()
            yield plane.tobytes()

    @classmethod
    def load(cls, data: bytes, at: int, n: int, levels: int) -> WaveletMatrix:
        planes, ranks, zeros, blocks = [], [], [], -(-n // STEP)
        kind = np.dtype("<u8" if n >= 1 << 32 else "<u4")
        for _ in range(levels):
            zeros.append(struct.unpack_from("<Q", data, at)[0])
            ranks.append(np.frombuffer(data, kind, blocks + 1, at + 8))
            at += 8 + (blocks + 1) * kind.itemsize
            planes.append(np.frombuffer(data, np.uint8, blocks * STEP // 8, at))
            at += blocks * STEP // 8
        return cls(n, planes, ranks, zeros)


def shard_parts(doc_ids: list, lengths: np.ndarray, ids: np.ndarray) -> Iterator[bytes]:
    """The pieces of a shard file: head, compressed document directory, bit planes."""
    matrix = WaveletMatrix.build(ids)
    known = np.array([d is not None for d in doc_ids], dtype=np.uint8).tobytes()
    keys = np.array([d or 0 for d in doc_ids], dtype="<i8").tobytes()
    directory = zlib.compress(known + keys + lengths.astype("<u8").tobytes(), 6)
    yield HEAD.pack(MAGIC, len(doc_ids), len(ids), matrix.levels, len(directory))
    yield directory
    yield from matrix.parts()


def read_shard(data: bytes) -> tuple[list, np.ndarray, WaveletMatrix]:
    magic, docs, n, levels, size = HEAD.unpack_from(data)
    if magic != MAGIC:
        raise ValueError("not a token shard")
    directory = zlib.decompress(data[HEAD.size : HEAD.size + size])
    known = np.frombuffer(directory, np.uint8, docs)
    keys = np.frombuffer(directory, "<i8", docs, docs).tolist()
    lengths = np.frombuffer(directory, "<u8", docs, 9 * docs).astype(np.int64)
    matrix = WaveletMatrix.load(data, HEAD.size + size, n, levels)
    return [k if ok else None for k, ok in zip(keys, known, strict=True)], lengths, matrix


LATIN = "".join(chr(c) for c in range(0x180) if chr(c).isalpha() and c != 0x130)
PLAIN = f"^[{LATIN}]+[.,]?$"
WORD_END = "</w>"
JOINED = 2000  # words handed over at a time


class WordEncoder:
    """Ids of distinct words by the tokenizers library.

    A word of Latin letters, with at most a full stop or comma behind, is one letter run for the
    vocabulary's rules (and that mark another), composed and cased letter by letter. Such runs go to
    the same model without the rules in front, which cost more than the merges, many at a time:
    the model closes each with a piece that says so. All other words go through the rules, one by one.
    """

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer, pre_tokenizers

        self.full = Tokenizer.from_file(path)
        self.bare = Tokenizer(self.full.model)
        self.bare.pre_tokenizer = pre_tokenizers.Sequence(
            [pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)]
        )
        names = self.full.get_vocab(with_added_tokens=True)
        self.closes = np.zeros(max(names.values()) + 1, dtype=bool)
        self.closes[[i for name, i in names.items() if name.endswith(WORD_END)]] = True
        self.marks = [np.array(self.full.encode(m, add_special_tokens=False).ids, dtype=np.uint32) for m in ".,"]

    def _stems(self, stems: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids, and the number of each stem."""
        texts = [" ".join(stems[i : i + JOINED]) for i in range(0, len(stems), JOINED)]
        parts = [np.array(e.ids, dtype=np.uint32) for e in self.bare.encode_batch_fast(texts, add_special_tokens=False)]
        ids = np.concatenate(parts) if parts else np.zeros(0, dtype=np.uint32)
        lengths = np.diff(np.flatnonzero(self.closes[ids]), prepend=-1)
        if len(lengths) != len(stems):
            raise ValueError("the vocabulary does not close each word once")
        return ids, lengths

    def runs(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the words one after the other, and the number of each word."""
        plain = pc.match_substring_regex(words, PLAIN)
        picked = words.filter(plain)
        coded = pc.utf8_lower(pc.utf8_rtrim(picked, ".,")).dictionary_encode()
        ids, n = self._stems(coded.dictionary.to_pylist())
        others = self.full.encode_batch_fast(words.filter(pc.invert(plain)).to_pylist(), add_special_tokens=False)
        rest = [np.array(e.ids, dtype=np.uint32) for e in others]
        # runs: the stems, the other words, the two marks, and nothing
        flat = np.concatenate([ids, *rest, *self.marks])
        lengths = np.concatenate([n, [len(r) for r in rest], [len(m) for m in self.marks], [0]]).astype(np.int64)
        nothing, first_mark = len(lengths) - 1, len(n) + len(rest)
        pair = np.full((len(words), 2), nothing, dtype=np.int64)
        is_plain = plain.to_numpy(zero_copy_only=False)
        pair[is_plain, 0] = coded.indices.to_numpy()
        pair[~is_plain, 0] = len(n) + np.arange(len(rest))
        for i, m in enumerate(".,"):
            ends = pc.ends_with(picked, m).to_numpy(zero_copy_only=False)
            pair[np.flatnonzero(is_plain)[ends], 1] = first_mark + i
        out, before = gather(pair.ravel(), np.cumsum(lengths) - lengths, lengths, flat)
        return out, np.diff(before[::2])


@lru_cache(maxsize=2)
def _encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def encode_texts(texts: pa.Array, path: str, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts, each followed by ``end_id``, and their lengths.

    The vocabulary's rules never look across white space, so the distinct words are encoded and put
    together again.
    """
    codes, offsets, words = split_words(texts)
    flat, lengths = _encoder(path).runs(words)
    lengths = np.append(lengths, 1)
    codes = np.insert(codes.astype(np.int64), offsets[1:], len(words))
    ids, before = gather(codes, np.cumsum(lengths) - lengths, lengths, np.append(flat, np.uint32(end_id)))
    marks = before[offsets + np.arange(len(offsets))]
    return ids, np.diff(marks)


def write_shards(
    docs: DataFrame, path: str, tokenizer_path: str, id_col="doc_id", text_col="text", end_id=END_ID,
    shard_tokens=SHARD_TOKENS,
) -> DataFrame:
    """Encode ``docs`` and write shard files below ``path`` in ascending id order; returns the
    manifest ``(part, shard, file, docs, tokens)``.

    Null texts are empty (the end id alone). Null ids come first; rows that repeat an id are ordered by a hash of the text, then by the text.
    A task names its files by its partition, and a file appears only when whole, so a task that runs again leaves the
    same files. An empty table writes no file.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, part = SharedFiles(path), TaskContext.get().partitionId()
        keys, lengths, ids, size, shard = [], [], [], 0, 0

        def flush() -> pa.RecordBatch:
            name = f"part-{part:06d}-{shard:04d}.wm"
            every = np.concatenate(ids)
            files.write(name, shard_parts(keys, np.concatenate(lengths), every))
            row = {"part": [part], "shard": [shard], "file": [name], "docs": [len(keys)], "tokens": [len(every)]}
            return pa.RecordBatch.from_pydict(row, schema=pa.schema([("part", pa.int32()), ("shard", pa.int32()), ("file", pa.string()), ("docs", pa.int64()), ("tokens", pa.int64())]))

        for batch in batches:
            for b in by_bytes(batch, "text", 24 << 20):
                got, n = encode_texts(b.column("text"), tokenizer_path, end_id)
                keys += b.column("id").to_pylist()
                lengths.append(n)
                ids.append(got)
                size += len(got)
                if size >= shard_tokens:
                    yield flush()
                    keys, lengths, ids, size, shard = [], [], [], 0, shard + 1
        if keys:
            yield flush()

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(text_col, F.lit("")).alias("text"))
    parts = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    # rows that share an id are told apart by their texts, so that ranges can part them
    dealt = rows.withColumn("h", F.xxhash64("text")).repartitionByRange(parts, "id", "h").sortWithinPartitions("id", "h", "text").drop("h")
    return saved(dealt.mapInArrow(run, "part int, shard int, file string, docs long, tokens long"), "manifest")


def read_shards(manifest: DataFrame, path: str) -> DataFrame:
    """Decode every shard: ``(part, shard, id, start, n_tokens, ids_crc32)``, start within the shard or, for a manifest with
    the column ``before`` (see ``shard_starts``), within the whole output."""
    placed = manifest if "before" in manifest.columns else manifest.withColumn("before", F.lit(0).cast("long"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files = SharedFiles(path)
        for b in batches:
            for part, shard, name, before in zip(*(b.column(c).to_pylist() for c in ("part", "shard", "file", "before")), strict=True):
                keys, lengths, matrix = read_shard(files.read(name))
                raw = memoryview(matrix.decode().astype("<u4", copy=False)).cast("B")
                ends = np.cumsum(lengths)
                crc = [zlib.crc32(raw[4 * (e - n) : 4 * e]) for e, n in zip(ends.tolist(), lengths.tolist(), strict=True)]
                n = len(keys)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([part] * n, pa.int32()), pa.array([shard] * n, pa.int32()), pa.array(keys, pa.int64()), pa.array(before + ends - lengths), pa.array(lengths), pa.array(crc, pa.int64())],
                    names=["part", "shard", "id", "start", "n_tokens", "ids_crc32"],
                )

    parts = max(1, int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    named = placed.select("part", "shard", "file", "before").repartition(parts, "part", "shard")  # a number: few bytes, much work
    return named.mapInArrow(run, "part int, shard int, id long, start long, n_tokens long, ids_crc32 long")


def shard_starts(manifest: DataFrame) -> DataFrame:
    """The manifest with ``before``, the tokens before each shard: those of earlier partitions, whose sums
    (one per partition, as many as Spark itself keeps track of) are put in order on the driver, and
    those of earlier shards of its own partition."""
    from pyspark.sql import Window as W

    spark, before, sums = manifest.sparkSession, 0, []
    for part, n in sorted((r["part"], r["n"]) for r in manifest.groupBy("part").agg(F.sum("tokens").alias("n")).collect()):
        sums.append((part, before))
        before += n
    earlier = F.coalesce(F.sum("tokens").over(W.partitionBy("part").orderBy("shard").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    placed = manifest.withColumn("inner", earlier).join(spark.createDataFrame(sums, "part int, outer long"), "part")
    return placed.withColumn("before", F.col("inner") + F.col("outer")).drop("inner", "outer")


def with_starts(found: DataFrame, manifest: DataFrame) -> DataFrame:
    """Starts over the whole output for rows that were read without them."""
    placed = shard_starts(manifest).select("part", "shard", "before")
    return found.join(placed, ["part", "shard"]).withColumn("start", F.col("start") + F.col("before")).drop("before")


def op2_token_file(spark, sf_dir) -> DataFrame:
    """``documents`` as token files and read back from them: doc_id, start, n_tokens and ids_crc32 per row. Nulls, empty and
    long texts, repeated ids and the empty table as in ``write_shards``."""
    from relsky import _tokenizer_assets

    path = scratch(spark, "tokens")
    manifest = write_shards(table(spark, sf_dir, "documents"), path, _tokenizer_assets.path("word_bpe_49k.json"))
    found = read_shards(shard_starts(manifest), path)
    return found.select(F.col("id").alias("doc_id"), "start", "n_tokens", "ids_crc32")
