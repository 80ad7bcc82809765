"""Pairs of items that share a group, by bitmaps: work and memory follow the memberships, and no pair is shuffled.

Ids are cut into blocks of WIDTH.  A group's members in one block are one list, and two lists of a group meet
in the cell of their blocks.  A cell holds a bitmap of second items for each first one, so a pair that many
groups name is one bit; when its groups are through, the bits become pairs (`project`) or are kept (`linked`).

Kept bits are a form of a symmetric graph for which no pair is ever a row: (base, nodes, bits, ends, near).  A row
has some nodes and their neighbours in the block that starts at base.  bits holds one bitmap of the block for each node; nodes
with few neighbours there come in other rows, where near lists their places and ends tells where each node's list ends.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WIDTH = 1 << 15
KEPT = 1 << 13  # width of the blocks of kept bits, a multiple of 64
_BATCH = 1 << 20
_NODES = 256  # of a row of kept bits
_SENT = 1 << 22  # nodes of a shard map that is sent to every task


def _flat(lists: list[pa.ListArray]) -> tuple[np.ndarray, np.ndarray]:
    """The values of all rows, and where each row ends."""
    sizes = np.concatenate([x.value_lengths().to_numpy(zero_copy_only=False) for x in lists])
    return np.concatenate([x.flatten().to_numpy(zero_copy_only=False) for x in lists]), np.append(0, np.cumsum(sizes))


def _meet(a_lists: list, b_lists: list, second: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First items, second items (those that there are, unless given), and for each first item the bitmap of its second ones."""
    (a, a_ends), (b, b_ends) = _flat(a_lists), _flat(b_lists)
    first, a = np.unique(a, return_inverse=True)
    if second is None:
        second, b = np.unique(b, return_inverse=True)
    words = -(-len(second) // 64)
    met = np.zeros((len(first), words), np.uint64)
    row = np.zeros(64 * words, np.uint8)
    for k in range(len(a_ends) - 1):
        at = b[b_ends[k] : b_ends[k + 1]]
        row[at] = 1
        met[a[a_ends[k] : a_ends[k + 1]]] |= np.packbits(row, bitorder="little").view(np.uint64)
        row[at] = 0
    return first, second, met


def _cell(a_blk: int, b_blk: int, a_lists: list, b_lists: list, width: int) -> Iterator[pa.RecordBatch]:
    first, second, met = _meet(a_lists, b_lists)
    src, found, n = [], [], 0
    for k, x in enumerate(first.tolist()):
        bits = np.unpackbits(met[k].view(np.uint8), count=len(second), bitorder="little")
        # in a block's own cell only later items follow
        low = np.searchsorted(second, x, "right") if a_blk == b_blk else 0
        hits = second[low + np.flatnonzero(bits[low:])]
        if len(hits):
            src.append(a_blk * width + x)
            found.append(hits)
            n += len(hits)
        if n >= _BATCH or n and k == len(first) - 1:
            yield _rows(src, b_blk * width, found)
            src, found, n = [], [], 0
    if n:
        yield _rows(src, b_blk * width, found)


def _rows(src: list[int], base: int, found: list[np.ndarray]) -> pa.RecordBatch:
    ends = np.append(0, np.cumsum([len(x) for x in found])).astype(np.int32)
    lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(found).astype(np.int32)))
    return pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(np.full(len(src), base, np.int64)), lists], ["src", "base", "found"])


_LINKED = pa.schema([("base", pa.int64()), ("nodes", pa.list_(pa.int64())), ("bits", pa.binary()), ("ends", pa.list_(pa.int32())), ("near", pa.list_(pa.int32()))])


def _kept(a_blk: int, b_blk: int, a_lists: list, b_lists: list, width: int) -> Iterator[pa.RecordBatch]:
    first, _, met = _meet(a_lists, b_lists, np.arange(width))
    met = met.view(np.uint8)
    if a_blk == b_blk:  # no item meets itself
        met[np.arange(len(first)), first >> 3] &= ~(1 << (first & 7)).astype(np.uint8)
    degree = np.bitwise_count(met).sum(1, dtype=np.int64)
    row = lambda *x: pa.RecordBatch.from_pylist([dict(zip(_LINKED.names, (b_blk * width, *x)))], _LINKED)
    many, few = np.flatnonzero(degree >= width // 32), np.flatnonzero((degree > 0) & (degree < width // 32))
    for at in (many[k : k + _NODES] for k in range(0, len(many), _NODES)):
        yield row(a_blk * width + first[at].astype(np.int64), met[at].tobytes(), None, None)
    for at in (few[k : k + _NODES] for k in range(0, len(few), _NODES)):
        near = np.nonzero(np.unpackbits(met[at], axis=1, bitorder="little"))[1]
        yield row(a_blk * width + first[at].astype(np.int64), None, np.cumsum(degree[at]).astype(np.int32), near.astype(np.int32))


def _cells(batches: Iterator[pa.RecordBatch], width: int, cell=_cell) -> Iterator[pa.RecordBatch]:
    """Rows come ordered by cell; one cell is held at a time."""
    now, a_lists, b_lists = None, [], []
    for batch in batches:
        x, y = (batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1))
        cuts = [0, *(np.flatnonzero((np.diff(x) != 0) | (np.diff(y) != 0)) + 1).tolist(), len(x)]
        for lo, hi in zip(cuts, cuts[1:]):
            if hi == lo:
                continue
            if now != (x[lo], y[lo]):
                if now:
                    yield from cell(*now, a_lists, b_lists, width)
                now, a_lists, b_lists = (int(x[lo]), int(y[lo])), [], []
            a_lists.append(batch.column(2).slice(lo, hi - lo))
            b_lists.append(batch.column(3).slice(lo, hi - lo))
    if now:
        yield from cell(*now, a_lists, b_lists, width)


def _met(members: DataFrame, width: int, which: str, cell, schema: str) -> DataFrame:
    """What `cell` makes of each cell of two blocks, among those that `which` names."""
    blk = F.floor(F.col("_i") / width)
    lists = members.where(F.col("_i").isNotNull() & F.col("_g").isNotNull()).groupBy("_g", blk.alias("_b")).agg(F.collect_list((F.col("_i") - blk * width).cast("int")).alias("_l"))
    a = lists.select("_g", F.col("_b").alias("a"), F.col("_l").alias("la"))
    b = lists.select("_g", F.col("_b").alias("b"), F.col("_l").alias("lb"))
    met = a.join(b, "_g").where(which).select("a", "b", "la", "lb")
    return met.repartition("a", "b").sortWithinPartitions("a", "b").mapInArrow(lambda batches: _cells(batches, width, cell), schema)


def project(members: DataFrame, width: int = WIDTH) -> DataFrame:
    """Distinct (src, dst), src < dst, of all items in a common group, from distinct rows (_i, _g) of whole numbers and groups."""
    rows = _met(members, width, "a < b OR a = b AND size(la) > 1", _cell, "src long, base long, found array<int>")
    return rows.select("src", "base", F.explode("found").alias("_d")).select("src", (F.col("base") + F.col("_d")).alias("dst"))


def linked(members: DataFrame) -> DataFrame:
    """The same graph in both directions, as kept bits."""
    return _met(members, KEPT, "a <> b OR size(la) > 1", _kept, "base long, nodes array<long>, bits binary, ends array<int>, near array<int>")


def is_linked(graph: DataFrame) -> bool:
    return "bits" in graph.columns


def nodes(graph: DataFrame) -> DataFrame:
    return graph.select(F.explode("nodes").alias("node")).distinct()


def _count(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    """Votes of each row's nodes by shard, from rows (nodes, bits, ends, near, at, shard); the last two are the block's part of the map."""
    for batch in batches:
        for k in range(batch.num_rows):
            nodes, bits, ends, near, at, shard = (batch.column(c)[k] for c in range(6))
            nodes, at, shard = (x.values.to_numpy(zero_copy_only=False) for x in (nodes, at, shard))
            names, shard = np.unique(shard, return_inverse=True)
            if bits.is_valid:
                bits = np.frombuffer(bits.as_buffer(), np.uint8).reshape(len(nodes), width // 8).view(np.uint64)
                votes = np.zeros((len(nodes), len(names)), np.int64)
                for s in range(len(names)):
                    mask = np.zeros(width, np.uint8)
                    mask[at[shard == s]] = 1
                    votes[:, s] = np.bitwise_count(bits & np.packbits(mask, bitorder="little").view(np.uint64)).sum(1, dtype=np.int64)
            else:
                ends, near = (x.values.to_numpy(zero_copy_only=False) for x in (ends, near))
                of = np.full(width, len(names))  # a column of its own for those without a shard
                of[at] = shard
                owner = np.repeat(np.arange(len(nodes)), np.diff(ends, prepend=0))
                votes = np.bincount(owner * (len(names) + 1) + of[near], minlength=len(nodes) * (len(names) + 1)).reshape(len(nodes), -1)[:, :-1]
            n, s = np.nonzero(votes)
            yield pa.RecordBatch.from_arrays([pa.array(nodes[n], pa.int64()), pa.array(names[s], pa.int32()), pa.array(votes[n, s], pa.int64())], ["node", "shard", "votes"])


def tally(graph: DataFrame, shard_map: DataFrame) -> DataFrame:
    """Ballots (node, shard, votes) from kept bits: each row meets its block's part of the map, so the links are never shuffled if that is sent to all."""
    base = F.floor(F.col("node") / KEPT) * KEPT
    far = shard_map.groupBy(base.alias("base")).agg(F.collect_list(F.struct((F.col("node") - base).cast("int").alias("at"), F.col("shard").cast("int").alias("shard"))).alias("_m"))
    far = far.select("base", F.col("_m.at").alias("at"), F.col("_m.shard").alias("shard"))
    met = graph.join(F.broadcast(far) if shard_map.count() <= _SENT else far, "base").select("nodes", "bits", "ends", "near", "at", "shard")
    return met.mapInArrow(lambda batches: _count(batches, KEPT), "node long, shard int, votes long").groupBy("node", "shard").agg(F.sum("votes").alias("votes"))


def local_count(graph: DataFrame, shard_map: DataFrame) -> tuple[int, int]:
    """(edges inside a shard, edges)"""
    at_home = F.when(F.col("shard") == F.col("home"), F.col("votes"))
    r = tally(graph, shard_map).join(shard_map.select("node", F.col("shard").alias("home")), "node").agg(F.coalesce(F.sum(at_home), F.lit(0)).alias("a"), F.coalesce(F.sum("votes"), F.lit(0)).alias("b")).first()
    return r["a"] // 2, r["b"] // 2
