"""Exact links between texts by the similarity of their shingle sets: every pair at the limit is found, and no other.

At a Jaccard similarity of 4/5 two sets of n and m shingles share at least 4/9 of n + m. With all shingles in one
order, such a pair shares one of the first n - ceil(4n/5) + 1 of each set. The order is by number of texts,
rarest first, so a text with a fifth of its shingles to itself has no partner and ends after one exchange. Texts that
share an early shingle are one cluster, and the clusters are compared by the sets themselves, block against block where
one is large. Links proposed from elsewhere (fingerprints) are checked on the sets first; texts that they join
are not compared with one another again, and a cluster that they join whole is done. Shingles are told apart by
64-bit hashes. The order and the proposals only save work: any would give the same components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relsky.llm.common import by_bytes, release_memory, saved
from relsky.llm.components import connected_components
from relsky.llm.simhash import shingle_hashes

OVER, UNDER = 4, 5  # a link is a similarity of at least OVER / UNDER
CHARS_A_PART = 3_000_000
LEAST_PARTS = 256
BLOCK_TEXTS, BLOCK_BYTES = 8_192, 48 << 20
SALTS = 8
DEALT = "part int, batch long, idx binary, tokens binary, counts binary"


def first_ones(n):
    """How many of ``n`` ordered shingles a partner must share one of."""
    return n - -(-OVER * n // UNDER) + 1


def _deal(width: int, parts: int):
    """(node, text) -> for each slice of texts and part of the hash space the hashes with the text's place in the
    slice, and one row of a negative part with the nodes and sizes of the slice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, number = TaskContext.get().partitionId() << 32, 0
        for whole in batches:
            for b in by_bytes(whole, "text"):
                sets = [np.unique(shingle_hashes(t.as_py(), width)) for t in b.column(1)]
                sizes = np.array([len(s) for s in sets], dtype="<i4")
                tokens, idx = np.concatenate(sets), np.repeat(np.arange(len(sets), dtype="<i4"), sizes)
                part = (tokens % np.uint64(parts)).astype(np.int32)
                order = np.argsort(part, kind="stable")
                tokens, idx, part = tokens[order], idx[order], part[order]
                cuts = np.flatnonzero(np.diff(part)) + 1
                spans = list(zip([0, *cuts.tolist()], [*cuts.tolist(), len(part)], strict=True)) if len(part) else []
                batch = task + number
                number += 1
                nodes = b.column(0).to_numpy().astype("<i8")
                cols = [
                    [-1 - batch % parts, *(int(part[a]) for a, _ in spans)],
                    [batch] * (1 + len(spans)),
                    [b"", *(idx[a:z].tobytes() for a, z in spans)],
                    [nodes.tobytes(), *(tokens[a:z].tobytes() for a, z in spans)],
                    [sizes.tobytes(), *(b"" for _ in spans)],
                ]
                kinds = [pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["part", "batch", "idx", "tokens", "counts"])
                del sets, tokens, idx, part, cols
        release_memory()

    return run


def _joined(column: pa.ChunkedArray, kind: str) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), kind)


def _count(x: pa.Table) -> pa.Table:
    """One part of the hash space: the hashes of more than one text, with the number of texts."""
    if x.num_rows == 0 or x.column("part")[0].as_py() < 0:
        return x
    _, at, count = np.unique(_joined(x.column("tokens"), "<u8"), return_inverse=True, return_counts=True)
    count = np.minimum(count, 65_535).astype("<u2")[at]
    keep, start, rows = count > 1, 0, []
    for batch, idx, tokens in zip(x.column("batch").to_pylist(), x.column("idx").to_pylist(), x.column("tokens").to_pylist(), strict=True):
        mine = slice(start, start + len(tokens) // 8)
        start, k = mine.stop, keep[mine]
        if k.any():
            rows.append((0, batch, np.frombuffer(idx, "<i4")[k].tobytes(), np.frombuffer(tokens, "<u8")[k].tobytes(), count[mine][k].tobytes()))
    cols = list(zip(*rows, strict=True)) or [()] * 5
    return pa.table([pa.array(c, f.type) for c, f in zip(cols, x.schema, strict=True)], schema=x.schema)


def _gather(x: pa.Table) -> pa.Table:
    """One slice of texts: those that may have a partner, with their shared hashes, rarest first."""
    own = np.array(x.column("part").to_pylist()) < 0
    info, rest = x.filter(pa.array(own)), x.filter(pa.array(~own))
    nodes, sizes = _joined(info.column("tokens"), "<i8"), _joined(info.column("counts"), "<i4").astype(np.int64)
    idx, tokens, counts = _joined(rest.column("idx"), "<i4"), _joined(rest.column("tokens"), "<u8"), _joined(rest.column("counts"), "<u2")
    order = np.lexsort((tokens, counts, idx))
    idx, tokens = idx[order], tokens[order]
    shared = np.bincount(idx, minlength=len(nodes))
    keep = np.flatnonzero(sizes - shared < first_ones(sizes))
    ends = np.cumsum(shared)
    blobs = [tokens[ends[i] - shared[i] : ends[i]].tobytes() for i in keep.tolist()]
    return pa.table({"node": nodes[keep], "n": sizes[keep], "tokens": pa.array(blobs, pa.binary())})


def _early(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(node, n, tokens) -> one (token, node) for every hash of which a partner must share one."""
    for whole in batches:
        for at in range(0, whole.num_rows, 512):
            b = whole.slice(at, 512)
            nodes, out, count = b.column(0).to_numpy(), [], []
            for n, tokens in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                t = np.frombuffer(tokens, "<i8")
                out.append(t[: max(0, first_ones(n) - (n - len(t)))])
                count.append(len(out[-1]))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out)), pa.array(np.repeat(nodes, count))], names=["token", "node"])


def set_edges(nodes: np.ndarray, n: np.ndarray, blobs: list[bytes], joined: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Edges that span the components of the texts at hand: a search that compares every text it reaches with
    those not reached yet that share an early hash with it. Texts with the same ``joined`` are reached together."""
    sets = [np.frombuffer(b, "<u8") for b in blobs]
    size = np.array([len(s) for s in sets])
    _, local = np.unique(np.concatenate(sets), return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(size)])
    mine = [local[a:z] for a, z in zip(starts, starts[1:], strict=False)]
    early = [t[: max(0, int(first_ones(k)) - (int(k) - len(t)))] for t, k in zip(mine, n, strict=True)]
    of, tokens = np.repeat(np.arange(len(sets)), [len(e) for e in early]), np.concatenate(early)
    order = np.argsort(tokens, kind="stable")
    of, tokens = of[order], tokens[order]
    left, marked, out = np.ones(len(sets), bool), np.zeros(len(local) + 1, bool), []
    fellows: dict[int, list[int]] = {}
    for i, known in enumerate(range(len(sets)) if joined is None else joined.tolist()):
        fellows.setdefault(known, []).append(i)
    mates = {i: members for members in fellows.values() for i in members}
    for first in range(len(sets)):
        if not left[first]:
            continue
        group, queue = list(mates[first]), list(mates[first])
        left[group] = False
        while queue and left.any():
            x = queue.pop()
            a, z = np.searchsorted(tokens, early[x]), np.searchsorted(tokens, early[x], side="right")
            near = np.zeros(len(sets), bool)
            for i, j in zip(a.tolist(), z.tolist(), strict=True):
                near[of[i:j]] = True
            near &= left & (UNDER * np.minimum(n, n[x]) >= OVER * np.maximum(n, n[x]))
            some = np.flatnonzero(near)
            marked[mine[x]] = True
            for at in range(0, len(some), 1024):
                part = some[at : at + 1024]
                ends = np.cumsum(size[part])
                hits = np.concatenate([[0], np.cumsum(marked[np.concatenate([mine[y] for y in part.tolist()])])])
                common = hits[ends] - hits[ends - size[part]]
                found = part[(OVER + UNDER) * common >= OVER * (n[part] + n[x])]
                for y in found.tolist():
                    if left[y]:
                        left[mates[y]] = False
                        group += mates[y]
                        queue += mates[y]
            marked[mine[x]] = False
        low = int(nodes[group].min())
        out += [(int(y), low) for y in nodes[group].tolist() if y != low]
    return out


def _compare(x: pa.Table) -> pa.Table:
    edges = set_edges(x.column("node").to_numpy(), x.column("n").to_numpy(), x.column("tokens").to_pylist(), x.column("joined").to_numpy())
    return pa.table([pa.array([e[i] for e in edges], pa.int64()) for i in range(2)], names=["src", "dst"])


def _check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(src, dst, n, tokens, other_n, other_tokens) -> the pairs at the limit."""
    for b in batches:
        keep = []
        for n, tokens, m, others in zip(*(b.column(i).to_pylist() for i in range(2, 6)), strict=True):
            common = len(np.intersect1d(np.frombuffer(tokens, "<u8"), np.frombuffer(others, "<u8"), assume_unique=True))
            keep.append((OVER + UNDER) * common >= OVER * (n + m))
        yield pa.RecordBatch.from_arrays([b.column(i).filter(pa.array(keep, pa.bool_())) for i in range(2)], names=["src", "dst"])


def _checked(proposed: DataFrame, sets: DataFrame, equal: DataFrame) -> DataFrame:
    """The proposed links between texts of ``sets`` that are at the limit. A text whose set stands for equal ones is
    taken by that; a text that is in neither has no partner."""
    for end in ("src", "dst"):
        proposed = proposed.join(equal.select(F.col("src").alias(end), F.col("dst").alias("stands")), end, "left").withColumn(end, F.coalesce("stands", end)).drop("stands")
    pairs = proposed.filter("src <> dst").distinct()
    pairs = pairs.join(sets.select(F.col("node").alias("src"), "n", "tokens"), "src")
    pairs = pairs.join(sets.select(F.col("node").alias("dst"), F.col("n").alias("other_n"), F.col("tokens").alias("other_tokens")), "dst")
    return pairs.select("src", "dst", "n", "tokens", "other_n", "other_tokens").mapInArrow(_check, "src long, dst long")


def set_links(docs: DataFrame, width: int = 5, block: int = BLOCK_TEXTS, proposed: DataFrame | None = None) -> DataFrame:
    """``docs(node, text)`` -> edges ``(src, dst)`` that span the components of the pairs whose sets of ``width``-word
    shingles have a Jaccard similarity of at least 4/5; texts without a word are alike. Nodes are not null; rows
    that repeat a node are linked each by its own text. ``proposed(src, dst)``, nodes that are named once each, are links
    to check first."""
    chars = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    dealt = docs.select("node", "text").mapInArrow(_deal(width, max(LEAST_PARTS, chars // CHARS_A_PART)), DEALT)
    shared = dealt.groupBy("part").applyInArrow(_count, DEALT)
    kept = saved(shared.groupBy("batch").applyInArrow(_gather, "node long, n long, tokens binary"), "sets")
    whole = F.length("tokens") == 8 * F.col("n")  # every hash is shared: equal sets are one
    twins = kept.filter(whole).select("node", "n", F.md5("tokens").alias("digest"), "tokens")
    one = saved(twins.groupBy("n", "digest").agg(F.min("node").alias("rep"), F.first("tokens").alias("tokens")), "set-reps")
    equal = twins.select("node", "n", "digest").join(one.select("n", "digest", "rep"), ["n", "digest"]).filter("node <> rep").select(F.col("node").alias("src"), F.col("rep").alias("dst"))
    sets = one.filter("n > 0").select(F.col("rep").alias("node"), "n", "tokens").union(kept.filter(~whole))
    early = saved(sets.mapInArrow(_early, "token long, node long"), "early")
    hubs = early.groupBy("token").agg(F.min("node").alias("hub"), F.count("*").alias("many")).filter("many > 1").select("token", "hub")
    clusters = saved(connected_components(early.join(hubs, "token").filter("node <> hub").select(F.col("node").alias("src"), F.col("hub").alias("dst")).distinct()), "clusters")
    rows, sure = sets.join(clusters, "node").withColumnRenamed("component", "cluster"), None
    if proposed is None:
        rows = saved(rows.withColumn("joined", F.col("node")), "clustered")
    else:
        sure = saved(_checked(proposed, sets, equal), "checked")
        known = saved(connected_components(sure), "known")
        rows = saved(rows.join(known, "node", "left").withColumn("joined", F.coalesce("component", "node")).drop("component"), "clustered")
    blocks = F.ceil(F.greatest(F.count("*") / F.lit(block), F.sum(F.length("tokens")) / F.lit(BLOCK_BYTES))).cast("int")
    per = rows.groupBy("cluster").agg(blocks.alias("blocks"), F.min("joined").alias("low"), F.max("joined").alias("high"))
    # a cluster's texts meet its number of blocks by salt, so neither they nor its blocks are one task's work
    per = per.filter("low <> high").select("cluster", "blocks", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    placed = rows.withColumn("salt", F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int")).join(per, ["cluster", "salt"])
    placed = placed.withColumn("block", F.pmod(F.xxhash64("node", F.lit("block")), F.col("blocks")).cast("int"))
    pairs = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least(o, "block").alias("l"), F.greatest(o, "block").alias("r")))
    units = placed.select("cluster", F.explode(pairs).alias("u"), "node", "n", "tokens", "joined").select("cluster", "u.l", "u.r", "node", "n", "tokens", "joined")
    found = saved(units.groupBy("cluster", "l", "r").applyInArrow(_compare, "src long, dst long"), "set-links").union(equal)
    return (found if sure is None else found.union(sure)).distinct()


def similar_groups(docs: DataFrame, width: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row of ``docs``: id and component, the smallest id reachable by links. A link is a Jaccard similarity
    of at least 4/5 between the ``width``-word shingle sets and nothing else.

    Null and blank texts are one class. Rows without an id are left out; rows that repeat an id
    are linked by each of their texts. An empty table gives an empty result.
    """
    rows = docs.filter(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("node"), F.col(text_col).alias("text"))
    parts = connected_components(set_links(rows, width)).withColumnRenamed("node", "member")
    return rows.join(parts, rows.node == parts.member, "left").select(F.col("node").alias(id_col), F.coalesce("component", "node").alias("component"))
