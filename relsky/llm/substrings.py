"""Removal of byte strings that occur more than once, by anchored contexts and suffix arrays.

Every window of ``LENGTH`` bytes names the smallest of its ``GRAM``-byte grams (by hash, leftmost on
ties) as its anchor, a choice that depends on the window's bytes alone, so equal windows meet at equal
anchors. Windows of one anchor are neighbours and form one context. Anchors met once are dropped
without looking at text again; contexts that are equal as a whole are settled by their hashes; the
contexts that share an anchor but differ are laid side by side, and a suffix array over them (two-stage
sorting) with the common prefixes of neighbours tells which of their windows repeat.

Two contexts pass for equal when the 64-bit hash of their anchors and the XXH3 of all their bytes, another 64 bits, agree. So of
the pairs of different contexts under one anchor one in 2**64 is taken for a repeat; nothing repeated is ever missed. Each task
remembers contexts it has met, and sends the first two of each on: a passage that a third of all documents share
reaches its anchor's task at most twice from every task.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import by_bytes, saved, table

LENGTH, GRAM = 200, 50
SLICE = 1 << 20  # bytes hashed at a time
HOT = 400  # contexts of one anchor beyond which its windows are counted by hash
REMEMBERED = 1 << 18  # contexts that a task remembers
BLOCK = 16  # windows counted together there at first
SORTED_BYTES = 1 << 18  # text under one suffix array
PLACE = (1 << 22) - 1
# fixed values: odd multipliers of the two rolling hashes, and of the mixer
BASES, MIXER = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95), np.uint64(0xFF51AFD7ED558CCD)


class _Powers:
    """Powers of a base and of its inverse modulo 2**64, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def reach(self, n: int):
        while len(self.up) <= n:
            k = len(self.up)
            self.up = np.concatenate([self.up, self.up * np.uint64(pow(self.base, k, 1 << 64))])
            self.down = np.concatenate([self.down, self.down * np.uint64(pow(self.inverse, k, 1 << 64))])
        return self.up, self.down


_POWERS = [_Powers(b) for b in BASES]


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * MIXER
    return x ^ (x >> np.uint64(29))


class Hashes:
    """Hashes of any substrings of a buffer, equal for equal bytes wherever they stand."""

    def __init__(self, data: np.ndarray, which: int):
        up, self.down = _POWERS[which].reach(len(data))
        self.sums = np.zeros(len(data) + 1, dtype=np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=self.sums[1:])

    def of(self, begin, end) -> np.ndarray:
        return _mixed((self.sums[end] - self.sums[begin]) * self.down[begin])


def bytes_hashes(data: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """XXH3 of the bytes of substrings."""
    view, digest = memoryview(np.ascontiguousarray(data)), xxhash.xxh3_64_intdigest
    return np.fromiter((digest(view[a:b]) for a, b in zip(begin.tolist(), end.tolist(), strict=True)), np.uint64, len(begin))


class Met:
    """Contexts met by a task, up to a bound, and whether two of them have been sent on."""

    def __init__(self, most: int = REMEMBERED):
        self.most, self.twice = most, np.zeros(0, dtype=bool)
        self.key = self.h = self.c = np.zeros(0, dtype=np.uint64)

    @staticmethod
    def _key(h, c):
        return _mixed(h + c * np.uint64(BASES[1]))

    def find(self, h: np.ndarray, c: np.ndarray) -> np.ndarray:
        """Places of the contexts, -1 for those not remembered."""
        if not len(self.key):
            return np.full(len(h), -1)
        key = self._key(h, c)
        at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        return np.where((self.key[at] == key) & (self.h[at] == h) & (self.c[at] == c), at, -1)

    def add(self, h: np.ndarray, c: np.ndarray, twice: np.ndarray) -> None:
        room = self.most - len(self.key)
        if room <= 0:
            return
        h, c, twice = h[:room], c[:room], twice[:room]
        key = np.concatenate([self.key, self._key(h, c)])
        order = np.argsort(key, kind="stable")
        self.key, self.h, self.c, self.twice = (x[order] for x in (key, np.concatenate([self.h, h]), np.concatenate([self.c, c]), np.concatenate([self.twice, twice])))


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` neighbours, from running minima of blocks in both directions."""
    n = len(x)
    padded = np.full(-(-n // width) * width, np.iinfo(x.dtype).max, dtype=x.dtype)
    padded[:n] = x
    blocks = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def anchors(data: np.ndarray, lengths: np.ndarray, length: int, gram: int, named: bool = True):
    """Contexts of the texts laid end to end in ``data``: (anchor hash, context hash if ``named``, text number,
    first and last window start, anchor), the latter three from the text's beginning."""
    n = len(data)
    none = [np.zeros(0, dtype=t) for t in (np.uint64, np.uint64, np.int64, np.int64, np.int64, np.int64)]
    if n < length:
        return none
    own = np.repeat(np.arange(len(lengths)), lengths)
    ends = np.cumsum(lengths)
    at = np.arange(n - gram + 1)
    hashes = Hashes(data, 0).of(at, at + gram)
    packed = (hashes & ~np.uint64(PLACE)) | at.astype(np.uint64)
    chosen = sliding_min(packed, length - gram + 1)
    starts = np.flatnonzero(np.arange(n - length + 1) + length <= ends[own[: n - length + 1]])
    if not len(starts):
        return none
    chosen = chosen[starts]
    new = np.flatnonzero((chosen[1:] != chosen[:-1]) | (starts[1:] != starts[:-1] + 1)) + 1
    low = starts[np.concatenate([[0], new])]
    high = starts[np.concatenate([new, [len(starts)]]) - 1]
    anchor = (chosen[np.concatenate([[0], new])] & np.uint64(PLACE)).astype(np.int64)
    shape = ((anchor - low) << 24 | (high - low)).astype(np.uint64)
    context = _mixed(bytes_hashes(data, low, high + length) ^ _mixed(shape + np.uint64(1))) if named else None
    text = own[low]
    before = (ends - lengths)[text]
    return [hashes[anchor], context, text, low - before, high - before, anchor - before]


def _bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string or binary column, and the length of each row."""
    flat = column.cast(pa.binary())
    lengths = pc.fill_null(pc.binary_length(flat), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    joined = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(flat)], pa.int32()), flat), b"")[0].as_py() if len(flat) else b""
    return np.frombuffer(joined, dtype=np.uint8), lengths


def _pieces(data: np.ndarray, lengths: np.ndarray, length: int) -> Iterator[tuple]:
    """(buffer, lengths, text numbers, offset): all texts at once, or one over-long text in parts that
    overlap by less than a window."""
    if len(data) <= 4 * SLICE:
        yield data, lengths, np.arange(len(lengths)), 0
        return
    begins = np.cumsum(lengths) - lengths
    for i, (b, n) in enumerate(zip(begins.tolist(), lengths.tolist(), strict=True)):
        for at in range(0, max(1, n - length + 1), SLICE):
            part = data[b + at : b + min(n, at + SLICE + length - 1)]
            yield part, np.array([len(part)]), np.array([i]), at


_ROW = "kind int, h long, c long, many boolean, id long, crc long, lo long, hi long"


def _find_anchors(length: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = Met()
        for batch in batches:
            got: list[list] = [[] for _ in range(5)]
            base = 0
            for b in by_bytes(batch, "text", SLICE):
                data, lengths = _bytes_of(b.column("text"))
                for part, n, numbers, offset in _pieces(data, lengths, length):
                    h, c, text, low, high, _ = anchors(part, n, length, gram)
                    for x, y in zip(got, (h, c, base + numbers[text], low + offset, high + offset), strict=True):
                        x.append(y)
                base += b.num_rows
            if not base:
                continue
            h, c, row, low, high = map(np.concatenate, got)
            order = np.lexsort((c, h))
            h, c, row, low, high = (x[order] for x in (h, c, row, low, high))
            first = np.concatenate([[True], (h[1:] != h[:-1]) | (c[1:] != c[:-1])]) if len(h) else np.zeros(0, bool)
            keep = np.flatnonzero(first)
            size = np.diff(np.append(keep, len(h)))
            # contexts met again within the batch are settled, one of them goes on to meet others; those of which
            # this task has sent two are settled as well, and no more of them go on
            place = met.find(h[keep], c[keep])
            sent = np.where(place >= 0, met.twice[place], False) if len(met.twice) else np.zeros(len(keep), bool)
            met.twice[place[place >= 0]] = True
            met.add(h[keep][place < 0], c[keep][place < 0], size[place < 0] > 1)
            many = np.repeat((size > 1) | sent, size)
            keep, settled = keep[~sent], np.flatnonzero(many)
            pick = np.concatenate([keep, settled])
            kind = np.repeat([0, 1], [len(keep), len(settled)])
            spread = _mixed(row[settled].astype(np.uint64) + h[settled])
            ids, crcs = b_take(batch, "id", row[pick]), b_take(batch, "crc", row[pick])
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(kind, pa.int32()), pa.array(np.concatenate([h[keep], spread]).view(np.int64)), pa.array(c[pick].view(np.int64)),
                    pa.array(many[pick]), ids, crcs, pa.array(low[pick]), pa.array(high[pick]),
                ],
                names=["kind", "h", "c", "many", "id", "crc", "lo", "hi"],
            )

    return run


def b_take(batch: pa.RecordBatch, name: str, rows: np.ndarray) -> pa.Array:
    return batch.column(name).take(pa.array(rows))


SETTLED, OPEN, HELPER, CROWD = 1, 0, 2, 3


def _settle(hot: int):
    """Rows sorted by (kind, h, c) -> settled intervals and the contexts still to be compared."""
    names = ["id", "crc", "lo", "hi", "h"]

    def judge(rows: pa.Table, crowded: bool) -> pa.Table | None:
        h, c = rows.column("h").to_numpy(), rows.column("c").to_numpy()
        many = rows.column("many").to_numpy(zero_copy_only=False).astype(bool)
        n = len(h)
        new_h = np.concatenate([[True], h[1:] != h[:-1]])
        new_c = new_h | np.concatenate([[True], c[1:] != c[:-1]])
        cs, hs = np.flatnonzero(new_c), np.flatnonzero(new_h)
        c_size = np.diff(np.append(cs, n))
        same = np.repeat(np.logical_or.reduceat(many, cs) | (c_size > 1), c_size)
        h_size = np.diff(np.append(hs, n))
        kinds = np.repeat(np.add.reduceat(new_c.astype(np.int64), hs), h_size)
        some_open = np.repeat(np.logical_or.reduceat(~same, hs), h_size)
        compare = (kinds > 1) & some_open
        crowd = np.full(n, True) if crowded else kinds > hot
        state = np.full(n, -1)
        state[same & ~many] = SETTLED
        extra = np.flatnonzero(compare & new_c & same)  # one of the settled ones, to be compared with
        lone = compare & ~same
        if crowded:
            lone = ~same
            extra = np.flatnonzero(new_c & same)
        state[lone] = np.where(crowd[lone], CROWD, OPEN)
        picked = np.concatenate([np.flatnonzero(state >= 0), extra])
        state = np.concatenate([state[state >= 0], np.where(crowd[extra], CROWD, HELPER)])
        if not len(picked):
            return None
        return rows.select(names).take(pa.array(picked)).append_column("state", pa.array(state, pa.int32()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, crowded = None, None  # rows of the anchor that may go on; the anchor that has been cut
        for b in batches:
            rows = pa.Table.from_batches([b])
            if not len(rows):
                continue
            kind = rows.column("kind").to_numpy()
            if (done := rows.filter(pa.array(kind == 1))).num_rows:
                yield from done.select(names).append_column("state", pa.array([SETTLED] * done.num_rows, pa.int32())).to_batches()
            rows = rows.filter(pa.array(kind == 0))
            if not len(rows):
                continue
            rows = pa.concat_tables([held, rows]).combine_chunks() if held is not None else rows.combine_chunks()
            h, parts = rows.column("h").to_numpy(), []
            tail = int(np.argmax(h == h[-1]))  # sorted: where the last anchor begins
            begin = int(np.argmax(h != crowded)) if crowded is not None and h[0] == crowded and (h != crowded).any() else 0
            if crowded is not None and h[0] == crowded and not begin:
                parts, held = [(rows, True)], None
            else:
                parts = [(rows.slice(0, begin), True), (rows.slice(begin, max(0, tail - begin)), False)]
                held = rows.slice(tail)
                if held.num_rows > 500_000:
                    crowded = h[-1]
                    parts, held = [*parts, (held, True)], None
            for part, whole in parts:
                if part.num_rows and (out := judge(part.combine_chunks(), whole)) is not None:
                    yield from out.to_batches()
        if held is not None and (out := judge(held.combine_chunks(), False)) is not None:
            yield from out.to_batches()

    return run


def suffix_order(data: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes in order of their first ``depth`` bytes at least, by two-stage sorting: those smaller
    than their successor are sorted directly, the others are induced by one scan over the buckets."""
    n = len(data)
    wide = np.concatenate([data.astype(np.int16), [-1]])
    step = np.sign(np.diff(wide))  # of each byte to its successor; the last suffix is larger than the empty one
    index = np.where(step != 0, np.arange(n), n - 1)
    decided = np.minimum.accumulate(index[::-1])[::-1]
    smaller = step[decided] > 0
    direct = np.flatnonzero(smaller)
    padded = np.concatenate([data, np.zeros(depth, dtype=np.uint8)])
    keys = np.lib.stride_tricks.as_strided(padded, (n, depth), (1, 1))[direct]
    direct = direct[np.argsort(np.ascontiguousarray(keys).view(f"S{depth}").ravel(), kind="stable")]
    counts = np.bincount(data, minlength=256)
    front = (np.cumsum(counts) - counts).tolist()
    larger = np.bincount(data[~smaller], minlength=256)
    order = np.full(n, -1, dtype=np.int64)
    place = np.array(front)[data[direct]] + larger[data[direct]]  # behind the larger ones of their bucket
    place += np.arange(len(direct)) - np.concatenate([[0], np.cumsum(np.bincount(data[direct], minlength=256))])[data[direct]]
    order[place] = direct
    out, text, up = order.tolist(), data.tolist(), smaller.tolist()
    out[front[text[-1]]] = n - 1  # the last suffix stands in front of its bucket
    front[text[-1]] += 1
    for i in range(n):
        j = out[i] - 1
        if j >= 0 and not up[j]:
            c = text[j]
            out[front[c]] = j
            front[c] += 1
    return np.array(out)


def repeated_windows(data: np.ndarray, allowed: np.ndarray, length: int) -> np.ndarray:
    """Which of the ``allowed`` positions begin a string of ``length`` bytes that also begins at
    another allowed position: neighbours in suffix order whose common prefix is that long."""
    order = suffix_order(data, length)
    order = order[allowed[order]]
    padded = np.concatenate([data, np.zeros(length, dtype=np.uint8)])
    rows = np.lib.stride_tricks.as_strided(padded, (len(data), length), (1, 1))
    out = np.zeros(len(data), dtype=bool)
    for at in range(0, max(0, len(order) - 1), 8192):
        a, b = order[at : at + 8192], order[at + 1 : at + 8193]
        a = a[: len(b)]
        near = rows[a, 0] == rows[b, 0]
        a, b = a[near], b[near]
        differ = rows[a] != rows[b]
        prefix = np.where(differ.any(axis=1), differ.argmax(axis=1), length)
        out[a[prefix >= length]] = True
        out[b[prefix >= length]] = True
    return out


def _runs(flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last index of each run of set flags."""
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1


def _sort_contexts(length: int):
    """Contexts sorted by anchor -> intervals of repeated windows."""

    def settle(rows: list[pa.RecordBatch]) -> pa.RecordBatch:
        table_ = pa.Table.from_batches(rows).combine_chunks()
        data, lengths = _bytes_of(table_.column("body").combine_chunks())
        ends = np.cumsum(lengths)
        joined = np.zeros(len(data) + len(lengths), dtype=np.uint8)  # a zero byte between contexts
        own = np.repeat(np.arange(len(lengths)), lengths)
        place = np.arange(len(data)) + own
        joined[place] = data
        inside = np.arange(len(data)) + length <= ends[own]
        allowed = np.zeros(len(joined), dtype=bool)
        allowed[place[inside]] = True
        found = repeated_windows(joined, allowed, length)[place]
        # a run of windows ends with its context: the last bytes of each begin none
        first, last = _runs(found)
        text = own[first]
        low = table_.column("lo").to_numpy()[text] - (ends - lengths)[text]
        wanted = table_.column("state").to_numpy()[text] == OPEN
        pick = pa.array(text[wanted])
        return pa.RecordBatch.from_arrays(
            [table_.column("id").combine_chunks().take(pick), table_.column("crc").combine_chunks().take(pick), pa.array((first + low)[wanted]), pa.array((last + low)[wanted])],
            names=["id", "crc", "lo", "hi"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, last = [], 0, None
        for b in batches:
            h = b.column("h").to_numpy(zero_copy_only=False)
            edges = [0, *(np.flatnonzero(h[1:] != h[:-1]) + 1).tolist(), len(h)] if len(h) else []
            lengths = pc.binary_length(b.column("body")).to_numpy(zero_copy_only=False)
            for x, y in zip(edges, edges[1:], strict=False):  # the rows of one anchor
                if size > SORTED_BYTES and h[x] != last:
                    yield settle(held)
                    held, size = [], 0
                held.append(b.slice(x, y - x))
                size, last = size + int(lengths[x:y].sum()), h[x]
        if held:
            yield settle(held)

    return run


def _block_hashes(length: int, gram: int):
    """Contexts of crowded anchors -> their windows in blocks, cut by distance to the anchor so that equal
    windows fall into equal blocks. hull: hashes of all bytes of the block's windows; core: of
    those that every window of a full block has."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in by_bytes(batch, "body", SLICE):
                data, lengths = _bytes_of(b.column("body"))
                _, _, text, low, high, anchor = anchors(data, lengths, length, gram, named=False)
                begins = np.cumsum(lengths) - lengths
                n = high - low + 1
                own = np.repeat(np.arange(len(n)), n)
                at = np.arange(len(own)) - (np.cumsum(n) - n)[own] + low[own]
                block = (anchor[own] - at) // BLOCK
                new = np.flatnonzero((own[1:] != own[:-1]) | (block[1:] != block[:-1])) + 1
                first, last = np.concatenate([[0], new]), np.concatenate([new, [len(own)]]) - 1
                own, block, lo, hi = own[first], block[first], at[first], at[last]
                text, anchor = text[own], anchor[own]
                base = begins[text]
                shape = _mixed(((anchor - lo) << 20 | (hi - lo)).astype(np.uint64) + np.uint64(1))
                hashes = [Hashes(data, w) for w in (0, 1)]
                one = (bytes_hashes(data, base + lo, base + hi + length) ^ shape).view(np.int64)
                two = (hashes[1].of(base + lo, base + hi + length) ^ shape).view(np.int64)
                core_at = base + anchor - block * BLOCK
                core = (hashes[0].of(core_at, core_at + length - BLOCK + 1) ^ _mixed(block.astype(np.uint64) + np.uint64(7))).view(np.int64)
                raw = data.tobytes()
                bodies = [raw[x:y] for x, y in zip((base + lo).tolist(), (base + hi + length).tolist(), strict=True)]
                start = b.column("lo").to_numpy()[text]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(one), pa.array(two), pa.array(core), b_take(b, "id", text), b_take(b, "crc", text), pa.array(lo + start), pa.array(hi + start), pa.array(bodies, pa.binary())],
                    names=["one", "two", "core", "id", "crc", "lo", "hi", "body"],
                )

    return run


def _window_hashes(length: int):
    """Blocks -> one row per window, under two hashes of its bytes, 64 bits each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in by_bytes(batch, "body", SLICE):
                data, lengths = _bytes_of(b.column("body"))
                own, ends = np.repeat(np.arange(len(lengths)), lengths), np.cumsum(lengths)
                at = np.flatnonzero(np.arange(len(data)) + length <= ends[own])
                text = own[at]
                one, two = bytes_hashes(data, at, at + length).view(np.int64), Hashes(data, 1).of(at, at + length).view(np.int64)
                start = at - (ends - lengths)[text] + b.column("lo").to_numpy()[text]
                columns = [b_take(b, x, text) for x in ("id", "crc", "wanted")]
                yield pa.RecordBatch.from_arrays([pa.array(one), pa.array(two), *columns, pa.array(start)], names=["one", "two", "id", "crc", "wanted", "lo"])

    return run


def _crowd(contexts: DataFrame, length: int, gram: int) -> DataFrame:
    """Intervals of repeated windows among contexts that share an anchor with very many others.

    Blocks that are equal as a whole are settled; of the others, only those whose core is met in
    another block, too, are taken apart. All of it is counting by hash, with partial aggregates.
    """
    blocks = saved(
        contexts.mapInArrow(_block_hashes(length, gram), "one long, two long, core long, id long, crc long, lo long, hi long, body binary"),
        "blocks",
    )
    hulls = saved(
        blocks.groupBy("one", "two", "core").agg(F.count("*").alias("n"), F.min(F.struct("id", "crc", "lo")).alias("at"), F.first("body").alias("body")),
        "hulls",
    )
    settled = blocks.join(hulls.filter("n > 1").select("one", "two"), ["one", "two"], "left_semi").select("id", "crc", "lo", "hi")
    cores = hulls.groupBy("core").agg(F.count("*").alias("k"), F.min("n").alias("least")).filter("k > 1 and least = 1").select("core")
    apart = hulls.join(cores, "core", "left_semi").select("at.id", "at.crc", "at.lo", (F.col("n") == 1).alias("wanted"), "body")
    windows = saved(apart.mapInArrow(_window_hashes(length), "one long, two long, id long, crc long, wanted boolean, lo long"), "windows")
    often = windows.groupBy("one", "two").agg(F.count("*").alias("n")).filter("n > 1").select("one", "two")
    single = windows.filter("wanted").join(often, ["one", "two"], "left_semi").select("id", "crc", "lo", F.col("lo").alias("hi"))
    return settled.union(single)


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """``docs(id, crc, text)`` -> ``(id, crc, lo, hi)``: first and last start of runs of windows that
    occur elsewhere (not merged with each other)."""
    rows = docs.mapInArrow(_find_anchors(length, gram), _ROW)
    found = saved(
        rows.repartition("h").sortWithinPartitions("kind", "h", "c").mapInArrow(
            _settle(hot), "id long, crc long, lo long, hi long, h long, state int"
        ),
        "anchors",
    )
    spans = found.filter(F.col("state") != SETTLED).groupBy("id", "crc").agg(F.collect_list(F.struct("h", "lo", "hi", "state")).alias("spans"))
    lit = docs.select(F.col("id").alias("i"), F.col("crc").alias("k"), F.encode("text", "utf-8").alias("body")).join(
        spans, F.col("i").eqNullSafe(F.col("id")) & (F.col("k") == F.col("crc"))
    )
    body = F.substring(F.col("body"), F.col("s.lo") + 1, F.col("s.hi") - F.col("s.lo") + length)
    contexts = saved(
        lit.select("id", "crc", "body", F.explode("spans").alias("s")).select(
            "id", "crc", "s.h", "s.lo", "s.state", body.alias("body")
        ),
        "contexts",
    )
    narrow = contexts.filter(F.col("state") != CROWD).repartition("h").sortWithinPartitions("h")
    compared = narrow.mapInArrow(_sort_contexts(length), "id long, crc long, lo long, hi long")
    crowd = _crowd(contexts.filter(F.col("state") == CROWD), length, gram)
    return found.filter(F.col("state") == SETTLED).select("id", "crc", "lo", "hi").union(compared).union(crowd)


def _cut(length: int):
    """Texts with their spans -> what is left of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in by_bytes(batch, "text", 8 << 20):
                out: list[list] = [[] for _ in range(5)]
                for text, lows, highs in zip(*(b.column(c) for c in ("text", "lows", "highs")), strict=True):
                    raw = text.as_buffer().to_pybytes() if text.as_buffer() is not None else b""
                    left, n, spans = raw, len(raw), []
                    if lows.is_valid:
                        low, high = lows.values.to_numpy(), highs.values.to_numpy() + length
                        order = np.argsort(low, kind="stable")
                        low, reach = low[order], np.maximum.accumulate(high[order])
                        new = np.concatenate([[0], np.flatnonzero(low[1:] > reach[:-1]) + 1])
                        spans = list(zip(low[new].tolist(), reach[np.append(new[1:], len(low)) - 1].tolist(), strict=True))
                        keep = [0, *(x for s in spans for x in s), n]
                        left = b"".join(raw[a:z] for a, z in zip(keep[::2], keep[1::2], strict=True))
                    for x, y in zip(out, (n, n - len(left), len(spans), hashlib.sha256(left).hexdigest(), left), strict=True):
                        x.append(y)
                n_bytes, n_removed, n_spans, digest, left = out
                yield pa.RecordBatch.from_arrays(
                    [b.column("id"), pa.array(n_bytes, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(n_spans, pa.int64()), pa.array(digest, pa.string()), pa.array(left, pa.binary())],
                    names=["id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"],
                )

    return run


def _named(rows: DataFrame) -> DataFrame:
    """Adds ``crc``, which with the id names a row: the text's checksum, and a number of its own beyond all checksums for rows
    that agree in both. Those rows are written down first, since the number must not change on a second reading."""
    rows = rows.select("id", F.crc32("text").alias("crc"), "text")
    shared = saved(rows.groupBy("id", "crc").agg(F.count("*").alias("n")).filter("n > 1").select(F.col("id").alias("i"), F.col("crc").alias("k")), "equal-names")
    if shared.isEmpty():
        return rows
    same = F.col("id").eqNullSafe(F.col("i")) & (F.col("crc") == F.col("k"))
    own = rows.join(shared, same, "left_semi").withColumn("crc", F.monotonically_increasing_id() + F.lit(1 << 33))
    return rows.join(shared, same, "left_anti").union(saved(own, "equal-rows"))


def remove_repeats(docs: DataFrame, id_col="doc_id", text_col="text", length: int = LENGTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """Per row of ``docs``: id, n_bytes, n_removed, n_spans, kept_sha256 and kept (the bytes left).

    Every byte covered by a string of ``length`` bytes that also starts anywhere else, in the same
    document or another, goes. Null texts are empty; texts shorter than ``length`` stay whole. Rows that repeat an
    id, and null ids, are rows of their own; equal rows are repeats of each other. An empty table gives an empty result, other
    columns play no part, and very long texts are read in parts that overlap by a window. What is left may end within a character, hence bytes.
    """
    rows = _named(docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(text_col, F.lit("")).alias("text")))
    spans = repeated_spans(rows, length, gram, hot).groupBy("id", "crc").agg(F.collect_list("lo").alias("lows"), F.collect_list("hi").alias("highs"))
    spans = spans.select(F.col("id").alias("i"), F.col("crc").alias("k"), "lows", "highs")
    met = rows.join(spans, F.col("id").eqNullSafe(F.col("i")) & (F.col("crc") == F.col("k")), "left").select("id", "text", "lows", "highs")
    out = met.mapInArrow(_cut(length), "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
    return out.withColumnRenamed("id", id_col)


def op6_repeated_substrings(spark, sf_dir) -> DataFrame:
    """``documents`` without their repeated strings of 200 bytes: doc_id, n_bytes, n_removed, n_spans and kept_sha256. Nulls,
    empty and long texts, repeated rows and the empty table as in ``remove_repeats``."""
    return remove_repeats(table(spark, sf_dir, "documents")).drop("kept")
