"""SimHash near-duplicates by covering locality-sensitive hashing.

Every bit position i of a fingerprint has a fixed nonzero vector m(i) over GF(2) of radius + 1
dimensions; table v (every nonzero vector of that space) keeps the positions with <m(i), v> = 1.
Positions where two fingerprints differ give at most ``radius`` linear conditions on v, so some v
is left that masks them all out: a pair within the radius collides in that table, always.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import saved, table
from relsky.llm.components import connected_components

BITS, RADIUS = 64, 4
LARGEST_BUCKET = 50_000
BLOCK = 25_000  # fingerprints; two blocks of a crowded bucket meet in a task
MOST_BLOCKS = 16  # of a bucket that is compared at once; beyond them it is divided first
SALTS = 8
CHUNK = 1 << 15


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 == 1 else x


def covering_masks(positions: list[int], radius: int) -> list[int]:
    """The bit masks of all tables, for the given bit positions."""
    space = (1 << (radius + 1)) - 1
    vector = {p: 1 + i % space for i, p in enumerate(positions)}
    return [sum(1 << p for p in positions if (vector[p] & v).bit_count() & 1) for v in range(1, space + 1)]


def shingle_hashes(text: str | None, width: int) -> np.ndarray:
    """XXH64 (seed 42) of all shingles of ``width`` words, repeats included; a shorter text is one shingle."""
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.empty(0, dtype="<u8")
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    last = ends[width - 1 :] if len(words) >= width else ends[-1:]
    digest, out = xxhash.xxh64_intdigest, np.empty(len(last), dtype="<u8")
    for at in range(0, len(last), CHUNK):
        pairs = zip(starts[at : at + CHUNK].tolist(), last[at : at + CHUNK].tolist(), strict=False)
        out[at : at + CHUNK] = [digest(joined[a:b], 42) for a, b in pairs]
    return out


def fingerprint(hashes: np.ndarray) -> int:
    """Bits that are set in over half of the hashes; zero without any."""
    ones = np.zeros(BITS, dtype=np.int64)
    for at in range(0, len(hashes), CHUNK):
        ones += np.unpackbits(hashes[at : at + CHUNK].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def signatures(docs: DataFrame, width: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, fp)`` for every row; a null or blank text has fingerprint 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = [_signed(fingerprint(shingle_hashes(t.as_py(), width))) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), pa.array(fps, pa.int64())], names=["id", "fp"])

    return docs.select(F.col(id_col).cast("long"), text_col).mapInArrow(run, "id long, fp long")


def link_bucket(fps: np.ndarray, reps: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Edges that span the components of one bucket: a search that compares each fingerprint it
    reaches with those not reached yet, so a dense ball costs little more than one pass."""
    out, rest = [], np.arange(len(fps))
    while len(rest) > 1:
        root, group, queue, rest = reps[rest[0]], [rest[0]], [rest[0]], rest[1:]
        while queue and len(rest):
            near = np.bitwise_count(fps[rest] ^ fps[queue.pop()]) <= radius
            if near.any():
                found = rest[near].tolist()
                queue += found
                group += found
                rest = rest[~near]
        if len(group) > 1:
            members = reps[group]
            root = members.min()
            out += [(int(x), int(root)) for x in members if x != root]
    return out


def _linker(radius: int, largest: int):
    def flush(path, fp, rep, out):
        """All rows of some whole buckets, sorted by bucket."""
        key = path[1:] != path[:-1]
        cuts = np.flatnonzero(key.any(axis=1)) + 1
        starts, ends = np.concatenate([[0], cuts]), np.concatenate([cuts, [len(fp)]])
        size = ends - starts
        two = starts[size == 2]
        near = two[np.bitwise_count(fp[two] ^ fp[two + 1]) <= radius]
        out["edges"] += zip(np.maximum(rep[near], rep[near + 1]).tolist(), np.minimum(rep[near], rep[near + 1]).tolist(), strict=True)
        for a, b in zip(starts[size > 2].tolist(), ends[size > 2].tolist(), strict=True):
            if b - a > largest:
                out["open"] += zip(path[a:b, 0].tolist(), path[a:b, 1].tolist(), fp[a:b].tolist(), rep[a:b].tolist(), strict=True)
            else:
                out["edges"] += link_bucket(fp[a:b], rep[a:b], radius)

    def table_of(out):
        edges, opened = list(set(out["edges"])), out["open"]
        none = [None] * len(edges)
        cols = [
            [e[0] for e in edges] + [None] * len(opened),
            [e[1] for e in edges] + [None] * len(opened),
            *([*none, *(_signed(int(o[i])) if i > 0 else int(o[i]) for o in opened)] for i in range(4)),
        ]
        out["edges"], out["open"] = [], []
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["src", "dst", "path", "key", "fp", "rep"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, crowded, out = [], None, {"edges": [], "open": []}
        for b in batches:
            if b.num_rows == 0:
                continue
            got = np.column_stack([b.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(4)])
            if crowded is not None:  # the rest of a bucket that is known to be too large
                more = (got[:, :2] == crowded).all(axis=1)
                n = len(more) if more.all() else int(np.argmin(more))
                out["open"] += map(tuple, got[:n].tolist())
                got, crowded = got[n:], crowded if n == len(more) else None
            if len(got):
                same = (got[:, :2] == got[-1, :2]).all(axis=1)
                tail = len(same) - int(np.argmin(same[::-1])) if not same.all() else 0
                if tail:  # a new bucket begins within this batch: what came before is whole
                    whole = np.concatenate([*held, got[:tail]])
                    flush(whole[:, :2], whole[:, 2].astype(np.uint64), whole[:, 3], out)
                    held = [got[tail:]]
                elif held and (held[-1][-1, :2] != got[0, :2]).any():
                    whole = np.concatenate(held)
                    flush(whole[:, :2], whole[:, 2].astype(np.uint64), whole[:, 3], out)
                    held = [got]
                else:
                    held.append(got)
                if sum(map(len, held)) > largest:
                    crowded = held[-1][-1, :2]
                    out["open"] += (tuple(r) for x in held for r in x.tolist())
                    held = []
            if len(out["edges"]) + len(out["open"]) > 100_000:
                yield table_of(out)
        if held:
            whole = np.concatenate(held)
            flush(whole[:, :2], whole[:, 2].astype(np.uint64), whole[:, 3], out)
        yield table_of(out)

    return run


def _meet(radius: int):
    def run(x: pa.Table) -> pa.Table:
        edges = link_bucket(x.column("fp").to_numpy().view(np.uint64), x.column("rep").to_numpy(), radius)
        return pa.table([pa.array([e[i] for e in edges], pa.int64()) for i in range(2)], names=["src", "dst"])

    return run


def _in_blocks(rows: DataFrame, radius: int) -> DataFrame:
    """``rows(path, key, fp, rep, blocks)`` of crowded buckets -> edges; every two blocks of a bucket meet in a task."""
    block = F.pmod(F.xxhash64("fp"), F.col("blocks"))
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda o: F.struct(F.least(o, block).alias("l"), F.greatest(o, block).alias("r")))
    units = rows.select("path", "key", F.explode(pairs).alias("u"), "fp", "rep").select("path", "key", "u.l", "u.r", "fp", "rep")
    return units.groupBy("path", "key", "l", "r").applyInArrow(_meet(radius), "src long, dst long")


def _sized(rows: DataFrame, block: int) -> DataFrame:
    """Crowded rows with the number of blocks of their bucket, met by salt: no bucket is one task's work."""
    per = rows.groupBy("path", "key").agg(F.ceil(F.count("*") / F.lit(block)).cast("long").alias("blocks"))
    per = per.select("path", "key", "blocks", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    salted = rows.withColumn("salt", F.pmod(F.xxhash64("fp"), F.lit(SALTS)).cast("int"))
    return salted.join(per, ["path", "key", "salt"]).drop("salt")


def near_links(reps: DataFrame, radius: int = RADIUS, largest: int = LARGEST_BUCKET, block: int = BLOCK, most_blocks: int = MOST_BLOCKS) -> DataFrame:
    """``reps(fp, rep)``, one row per distinct fingerprint -> edges ``(src, dst)`` between
    representatives that span, within every bucket, the components of the radius.

    A bucket of more than ``largest`` fingerprints is never held whole. Up to ``most_blocks`` blocks it is compared block
    against block. A larger one first passes through a second family of masks over the bits it has not fixed yet, which
    keeps the guarantee; buckets that are crowded even then are compared block against block whatever their size. So
    a row has at most 31 x 31 copies at radius 4, and no pair is lost.
    """
    schema = "src long, dst long, path long, key long, fp long, rep long"

    def pass_through(todo: DataFrame, tables: list[tuple[int, int, int]]) -> DataFrame:
        """``tables``: (path of the rows, number, mask)."""
        masks = F.create_map(*(x for p in sorted({t[0] for t in tables}) for x in (F.lit(p).cast("long"), F.array(*(F.struct(F.lit(n).cast("long").alias("n"), F.lit(_signed(m)).cast("long").alias("m")) for q, n, m in tables if q == p)))))
        rows = todo.select("*", F.explode(masks[F.col("path")]).alias("t"))
        keyed = rows.select(F.col("t.n").alias("path"), F.col("fp").bitwiseAND(F.col("t.m")).alias("key"), "fp", "rep")
        return saved(keyed.repartition("path", "key").sortWithinPartitions("path", "key").mapInArrow(_linker(radius, largest), schema), "links")

    first = {1 + i: m for i, m in enumerate(covering_masks(list(range(BITS)), radius))}
    out = pass_through(reps.select(F.lit(0).cast("long").alias("path"), "fp", "rep"), [(0, n, m) for n, m in first.items()])
    edges, crowded = out.filter("src is not null").select("src", "dst"), out.filter("src is null").select("path", "key", "fp", "rep")
    if crowded.isEmpty():
        return edges.distinct()
    crowded = saved(_sized(crowded, block), "crowded")
    edges = edges.union(saved(_in_blocks(crowded.filter(F.col("blocks") <= most_blocks), radius), "block-links"))
    larger = crowded.filter(F.col("blocks") > most_blocks)
    left = [r.path for r in larger.select("path").distinct().collect()]  # at most as many as there are tables
    if not left:
        return edges.distinct()
    second = [(p, m) for p in left for m in covering_masks([i for i in range(BITS) if not first[p] >> i & 1], radius)]
    tables = [(p, 1 + len(first) + i, first[p] | m) for i, (p, m) in enumerate(second)]
    out = pass_through(larger.select("path", "fp", "rep"), tables)
    crowded = out.filter("src is null").select("path", "key", "fp", "rep")
    edges = edges.union(out.filter("src is not null").select("src", "dst"))
    return edges.union(saved(_in_blocks(_sized(crowded, block), radius), "block-links")).distinct()


def _classed(docs: DataFrame, width: int, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """``(id, fp)`` of every row, and ``(fp, rep)`` of every fingerprint with its smallest id."""
    sig = saved(signatures(docs, width, id_col, text_col), "sig")
    return sig, saved(sig.groupBy("fp").agg(F.min("id").alias("rep")), "reps")


def proposed_links(docs: DataFrame, width: int, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text", largest: int = LARGEST_BUCKET) -> DataFrame:
    """Edges ``(src, dst)`` that span the groups of ``near_groups``, for a check of the texts themselves. Null ids
    are in none; rows as in ``near_groups``."""
    sig, reps = _classed(docs, width, id_col, text_col)
    same = sig.join(reps, "fp").filter("id <> rep").select(F.col("id").alias("src"), F.col("rep").alias("dst"))
    return near_links(reps.filter("rep is not null"), radius, largest).union(same)


def near_groups(
    docs: DataFrame, width: int = 4, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text",
    largest: int = LARGEST_BUCKET,
) -> DataFrame:
    """Per row of ``docs``: id, fp (signed 64 bits) and component (smallest id reachable by links
    of at most ``radius`` bits).

    Null and blank texts have fingerprint 0 and are linked like any other. Equal fingerprints are
    one class; the class is represented by its smallest id. Rows whose id is null get the component
    of their class (null if no row of the class has an id); rows that repeat an id are classed
    each by its own text. Texts of any length are read whole, hashes a slice at a time. An empty table gives an empty
    result; other columns play no part.
    """
    sig, reps = _classed(docs, width, id_col, text_col)
    parts = connected_components(near_links(reps.filter("rep is not null"), radius, largest))
    classes = reps.join(parts, reps.rep == parts.node, "left").select(
        F.col("fp"), F.coalesce("component", "rep").alias("component")
    )
    return sig.join(classes, "fp").select(F.col("id").alias(id_col), "fp", "component")


def op9_simhash(spark, sf_dir) -> DataFrame:
    """Fingerprint and component of every document, 4 words to a shingle and links at 4 bits: doc_id, fingerprint and
    component_id. Nulls, blank and long texts, repeats and the empty table as in ``near_groups``."""
    found = near_groups(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), F.col("component").alias("component_id"))
