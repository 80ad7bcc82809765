"""Removal of repeated byte strings with distributed suffix sorting.

A byte is removed if some string of `length` bytes that covers it also starts earlier: in a
document with a smaller id, or earlier in the same document.  Matches stay inside documents.

Sorting every suffix of a corpus would move each of them several times.  Most can't matter, so
the text is first cut into the parts that can:

  1. Every window of `length` bytes is named by its anchor, the 32-byte string in it with the
     smallest hash (the first of equals).  Equal windows have equal anchors, and neighbouring
     windows mostly share theirs, so there is about one anchor for each 35 bytes.  A snippet
     is what the windows of one anchor cover, about 135 bytes.
  2. Snippets are dealt out by their anchor.  An anchor that occurs once has nothing to
     remove.  Of equal snippets all but the earliest are removed whole.  Only where an anchor
     has several different snippets is it open which of their windows repeat.
  3. The open snippets are sorted by the difference-cover algorithm (`dc3`): sampled triples are
     sorted and named, the names are sorted recursively, the remaining suffixes are merged
     in, and neighbours in the order are compared over `length` bytes.  A range of anchors is
     one independent sort, which distributes the work.
  4. An anchor with very many different snippets would be too much for one task.  Its windows
     are spread over the cluster by their own hash instead, and the earliest of each is found
     by a plain aggregate.  (`hot` sets the limit.)
  5. The removed spans of a document are joined to its text and merged.

Hashes have 64 bits for snippets of one anchor (so 128 together) and 128 for windows; step 3
compares bytes.

Edge cases: a null text is empty, and texts shorter than `length` lose nothing; null ids come
before all others; repeated rows (equal id and text) are one document and each get its
result; different texts of one id (or of none) are documents of their own, in the order of a hash of the text; a text has less than 2**31 bytes and is read whole; an
empty table gives no rows; extra columns are ignored by `find` and kept by `remove`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, fresh_path, table
from .dc3 import suffix_array
from .scan import mix, prefix_sums, slices, span_hash, text_buffers

LENGTH = 100
GRAM = 32
SLICE = 1 << 20
HOT = 4096
HELD = 4_000_000
SORTED = 1_200_000
BUCKET_BYTES = 8 << 20  # of text for a bucket of anchors, about
_LOW = np.uint64(0xFFFFFF)
NARROW = 1 << 24  # texts whose places fit beside 40 bits of a hash
_ENTRY = np.dtype([("anchor", "<u8"), ("snippet", "<u8"), ("doc", "<i8"), ("start", "<i4"), ("end", "<i4")])


def anchors(raw: np.ndarray, offsets: np.ndarray, length: int, gram: int = GRAM):
    """(anchor hash, document, first byte, end byte) of the snippets of texts in one buffer of less than 2**24 windows; and the prefix sums."""
    n = len(raw)
    span = length - gram + 1
    sums = prefix_sums(raw)
    none = np.zeros(0, np.int64)
    if n < length:
        return np.zeros(0, np.uint64), none, none, none, sums
    i = np.arange(n - gram + 1)
    hashes = span_hash(sums, i, i + gram)
    if n < NARROW:
        key = (hashes & ~_LOW) | i.astype(np.uint64)
        count = len(key)
        padded = np.full(-(-count // span) * span, np.uint64(0xFFFFFFFFFFFFFFFF))
        padded[:count] = key
        rows = padded.reshape(-1, span)
        ahead = np.minimum.accumulate(rows, 1).reshape(-1)
        behind = np.minimum.accumulate(rows[:, ::-1], 1)[:, ::-1].reshape(-1)
        windows = count - span + 1
        spot = (np.minimum(behind[:windows], ahead[span - 1 : span - 1 + windows]) & _LOW).astype(np.int64)
    else:  # one very long text: in overlapping stretches
        spot, step, at = [], 1 << 23, 0
        view = np.lib.stride_tricks.sliding_window_view
        while at < len(hashes) - span + 1:
            part = hashes[at : at + step + span - 1]
            spot.append(np.concatenate([view(part[j : j + 65536 + span - 1] & ~_LOW, span).argmin(1) + j + at + np.arange(min(65536, len(part) - span + 1 - j)) for j in range(0, len(part) - span + 1, 65536)]))
            at += step
        spot = np.concatenate(spot)
    start = np.arange(len(spot))
    doc = np.searchsorted(offsets, start, "right") - 1
    inside = start + length <= offsets[doc + 1]
    spot, start, doc = spot[inside], start[inside], doc[inside]
    if not len(spot):
        return np.zeros(0, np.uint64), none, none, none, sums
    head = np.flatnonzero(np.append(True, (spot[1:] != spot[:-1]) | (doc[1:] != doc[:-1])))
    size = np.diff(np.append(head, len(spot)))
    return hashes[spot[head]], doc[head], start[head], start[head] + size - 1 + length, sums


def _settle(e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entries without those that repeat an earlier equal snippet, and those repeats.  Equal places are one entry."""
    order = np.lexsort((e["start"], e["doc"], e["snippet"], e["anchor"]))
    e = e[order]
    if not len(e):
        return e, e
    same = np.append(False, (e["anchor"][1:] == e["anchor"][:-1]) & (e["snippet"][1:] == e["snippet"][:-1]))
    place = np.append(False, (e["doc"][1:] == e["doc"][:-1]) & (e["start"][1:] == e["start"][:-1]))
    return e[~same], e[same & ~place]


def _pack(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    return (lo.astype(np.int64) << 32) | hi.astype(np.int64)


_BLOBS = "bucket int, blob binary"
_FOUND = "kind int, doc_id long, span long, anchor long"  # kind 0: removed, 1: open, 2: open and hot


def _scan(docs: DataFrame, buckets: int, length: int) -> DataFrame:
    """Blobs of entries by bucket; repeats inside a slice travel as spans, in buckets below 0."""

    def run(batches):
        for part in slices(batches, "text", SLICE):
            raw, offsets = text_buffers(part.column(1))
            ids = part.column(0).to_numpy(zero_copy_only=False)
            anchor, doc, start, end, sums = anchors(raw, offsets, length)
            if not len(anchor):
                continue
            e = np.empty(len(anchor), _ENTRY)
            e["anchor"], e["snippet"] = anchor, span_hash(sums, start, end)
            e["doc"], e["start"], e["end"] = ids[doc], start - offsets[doc], end - offsets[doc]
            first, repeats = _settle(e)
            bucket = (mix(first["anchor"]) % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            first, bucket = first[order], bucket[order]
            cuts = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
            names = bucket[cuts].tolist()
            blobs = [x.tobytes() for x in np.split(first, cuts[1:])]
            if len(repeats):
                names.append(-1 - int(bucket[0]))
                blobs.append(repeats.tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), pa.array(blobs, pa.binary())], ["bucket", "blob"])

    return docs.mapInArrow(run, _BLOBS)


def _rows(kind: int, e: np.ndarray) -> pa.RecordBatch:
    span = _pack(e["start"], e["end"])
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(e), kind, np.int32)), pa.array(e["doc"].copy()), pa.array(span), pa.array(e["anchor"].view(np.int64) if e["anchor"].flags.contiguous else e["anchor"].copy().view(np.int64))], ["kind", "doc_id", "span", "anchor"])


def _resolve(blobs: DataFrame, hot: int, held: int) -> DataFrame:
    """Removed and open snippets of the entries, bucket after bucket; no more than `held` entries are kept at once, except of cold anchors."""

    def run(batches):
        kept, size, now, hot_anchors = [], 0, None, np.zeros(0, np.uint64)

        def squeeze(kept, last):
            """Settled entries; repeats, and the entries of anchors that are hot, go out."""
            nonlocal hot_anchors
            e, repeats = _settle(np.concatenate(kept))
            out = [_rows(0, repeats)] if len(repeats) else []
            if len(e):
                _, which, count = np.unique(e["anchor"], return_inverse=True, return_counts=True)
                hot_anchors = np.union1d(hot_anchors, e["anchor"][count[which] > hot])
                is_hot = np.isin(e["anchor"], hot_anchors)
                if is_hot.any():
                    out.append(_rows(2, e[is_hot]))
                several = count[which] > 1
                if last:
                    out += [_rows(1, e[several & ~is_hot])] if (several & ~is_hot).any() else []
                    e = e[:0]
                else:
                    e = e[~is_hot]
            return e, out

        for batch in batches:
            for bucket, blob in zip(batch.column(0).to_pylist(), batch.column(1)):
                e = np.frombuffer(blob.as_buffer(), _ENTRY)
                if bucket < 0:
                    yield _rows(0, e)
                    continue
                if bucket != now and kept:
                    yield from squeeze(kept, True)[1]
                    kept, size, hot_anchors = [], 0, hot_anchors[:0]
                now = bucket
                kept.append(e)
                size += len(e)
                if size > held:
                    e, out = squeeze(kept, False)
                    yield from out
                    kept, size = [e], 0  # anew, so that a bucket of cold anchors is not squeezed for each blob
        if kept:
            yield from squeeze(kept, True)[1]

    return blobs.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, _FOUND)


def _snippets(open_rows: DataFrame, docs: DataFrame) -> DataFrame:
    """(kind, anchor, doc_id, start, bytes) of open snippets."""
    wanted = open_rows.groupBy("doc_id").agg(F.collect_list(F.struct("kind", "anchor", "span")).alias("wanted"))
    joined = docs.join(wanted, "doc_id").select("doc_id", "text", "wanted")

    def run(batches):
        for part in slices(batches, "text", SLICE):
            raw, offsets = text_buffers(part.column(1))
            lists = part.column(2)
            flat, doc = lists.flatten(), np.repeat(np.arange(part.num_rows), lists.value_lengths().to_numpy(zero_copy_only=False))
            span = flat.field(2).to_numpy(zero_copy_only=False)
            lo, hi = span >> 32, span & 0xFFFFFFFF
            data = raw.tobytes()
            base = offsets[doc]
            pieces = [data[a:b] for a, b in zip((base + lo).tolist(), (base + hi).tolist())]
            yield pa.RecordBatch.from_arrays([flat.field(0), flat.field(1), part.column(0).take(pa.array(doc)), pa.array(lo), pa.array(pieces, pa.binary())], ["kind", "anchor", "doc_id", "start", "bytes"])

    return joined.mapInArrow(run, "kind int, anchor long, doc_id long, start long, bytes binary")


def repeated_windows(pieces: list[bytes], doc: np.ndarray, start: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(piece, first byte in it) of the windows that also start earlier, in (doc, start) order of their places.

    The pieces are sorted as one text, each ended by a sign of its own.
    """
    size = np.array([len(x) for x in pieces])
    n = len(pieces)
    begin = np.cumsum(size + 1) - size - 1
    text = np.empty(int(size.sum()) + n, np.int64)
    text[begin + size] = np.arange(1, n + 1)
    inside = np.ones(len(text), bool)
    inside[begin + size] = False
    raw = np.frombuffer(b"".join(pieces), np.uint8)
    text[inside] = raw.astype(np.int64) + n + 1
    order = suffix_array(text)
    piece = np.repeat(np.arange(n), size + 1)
    whole = order + length <= (begin + size)[piece[order]]  # suffixes with a whole window
    order = order[whole]
    if not len(order):
        return order, order
    # neighbours in the order: equal over `length` bytes?
    equal = np.zeros(len(order), bool)
    signs = np.where(inside, text - n - 1, 0).astype(np.uint8)
    view = np.lib.stride_tricks.sliding_window_view(signs, length)
    for a in range(1, len(order), 1 << 16):
        b = min(a + (1 << 16), len(order))
        equal[a:b] = (view[order[a:b]] == view[order[a - 1 : b - 1]]).all(1)
    group = np.cumsum(~equal)
    p = piece[order]
    at = start[p] + order - begin[p]
    # the earliest of each group stays
    sub = np.lexsort((at, doc[p], group))
    g, d, s = group[sub], doc[p][sub], at[sub]
    later = np.append(False, g[1:] == g[:-1])
    head = np.flatnonzero(~later)[np.cumsum(~later) - 1]
    removed = later & ((d != d[head]) | (s != s[head]))
    sub = sub[removed]
    return p[sub], order[sub] - begin[p[sub]]


def _sort(snippets: DataFrame, length: int) -> DataFrame:
    """Removed spans from the open snippets, by suffix sorts over whole anchors."""

    def solve(anchor, doc, start, pieces):
        piece, at = repeated_windows(pieces, doc, start, length)
        order = np.lexsort((at, piece))
        piece, at = piece[order], at[order]
        # windows that start side by side are one span
        head = np.append(True, (piece[1:] != piece[:-1]) | (at[1:] != at[:-1] + 1)) if len(piece) else np.zeros(0, bool)
        first = np.flatnonzero(head)
        last = np.append(first[1:], len(piece)) - 1 if len(first) else first
        lo = start[piece[first]] + at[first]
        hi = start[piece[first]] + at[last] + length
        return pa.RecordBatch.from_arrays([pa.array(doc[piece[first]]), pa.array(_pack(lo, hi))], ["doc_id", "span"])

    def run(batches):
        rows: list[tuple] = []
        size = 0
        for batch in batches:
            for row in zip(*[c.to_pylist() for c in batch.columns]):
                if size >= SORTED and row[0] != rows[-1][0]:
                    a, d, s, b = zip(*rows)
                    yield solve(a, np.array(d, np.int64), np.array(s, np.int64), list(b))
                    rows, size = [], 0
                rows.append(row)
                size += len(row[3]) + 1
        if rows:
            a, d, s, b = zip(*rows)
            yield solve(a, np.array(d, np.int64), np.array(s, np.int64), list(b))

    dealt = snippets.select("anchor", "doc_id", "start", "bytes").repartition("anchor").sortWithinPartitions("anchor")
    return dealt.mapInArrow(run, "doc_id long, span long")


def _spread_windows(snippets: DataFrame, length: int) -> DataFrame:
    """Removed spans of the snippets of hot anchors, window by window."""

    def run(batches):
        for part in slices(batches, "bytes", 1 << 20):
            raw, offsets = text_buffers(part.column(2))
            sums = prefix_sums(raw)
            count = np.maximum(np.diff(offsets) - length + 1, 0)
            row = np.repeat(np.arange(part.num_rows), count)
            nth = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
            a = offsets[row] + nth
            h = span_hash(sums, a, a + length)
            other = span_hash(prefix_sums(raw ^ np.uint8(0x5A)), a, a + length)
            start = part.column(1).to_numpy(zero_copy_only=False)[row] + nth
            yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(row)), pa.array(start), pa.array(h.view(np.int64)), pa.array(other.view(np.int64))], ["doc_id", "start", "h", "g"])

    windows = snippets.select("doc_id", "start", "bytes").mapInArrow(run, "doc_id long, start long, h long, g long")
    firsts = windows.groupBy("h", "g").agg(F.min(F.struct("doc_id", "start")).alias("first"))
    later = windows.join(firsts, ["h", "g"]).where((F.col("doc_id") != F.col("first.doc_id")) | (F.col("start") != F.col("first.start")))
    return later.select("doc_id", (F.shiftleft("start", 32) + F.col("start") + length).alias("span"))


def spans(docs: DataFrame, length: int = LENGTH, hot: int = HOT, held: int = HELD, size: int = 0) -> DataFrame:
    """(doc_id, span) of removed strings of docs (doc_id long without nulls, one text each; text of `size` bytes in all); span is start * 2**32 + end.  Spans may overlap."""
    spark = docs.sparkSession
    buckets = max(8 * int(spark.conf.get("spark.sql.shuffle.partitions")), size // BUCKET_BYTES)
    path = fresh_path(spark, "substrings")
    _resolve(_scan(docs, buckets, length), hot, held).write.parquet(f"{path}/found")
    found = spark.read.schema(_FOUND).parquet(f"{path}/found")
    _snippets(found.where("kind > 0"), docs).write.parquet(f"{path}/open")
    opened = spark.read.schema("kind int, anchor long, doc_id long, start long, bytes binary").parquet(f"{path}/open")
    out = found.where("kind = 0").select("doc_id", "span").union(_sort(opened.where("kind = 1"), length))
    if opened.where("kind = 2").limit(1).count():
        out = out.union(_spread_windows(opened.where("kind = 2"), length))
    return out


def merged(packed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs covered by packed spans; touching spans are one run."""
    packed = np.sort(packed)
    lo, hi = packed >> 32, packed & 0xFFFFFFFF
    reach = np.maximum.accumulate(hi)
    head = np.append(True, lo[1:] > reach[:-1]) if len(lo) else np.zeros(0, bool)
    first = np.flatnonzero(head)
    return lo[first], reach[np.append(first[1:], len(lo)) - 1] if len(first) else first


def _keyed(docs: DataFrame) -> tuple[DataFrame, int]:
    """(key, doc_id, text) and the bytes of all texts.

    The key is the id where ids are whole and name one text each.  Else it is the place among all
    different pairs of id and text, in the order of the id, then of a hash of the text.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    mark = F.xxhash64(F.coalesce("text", F.lit("")))
    ids = rows.groupBy("doc_id").agg(F.min(mark).alias("a"), F.max(mark).alias("b"), F.sum(F.octet_length("text")).alias("n"))
    r = ids.agg(F.max(F.col("doc_id").isNull() | (F.col("a") != F.col("b"))).alias("mixed"), F.sum("n").alias("n")).first()
    if not r["mixed"]:
        return rows.select(F.col("doc_id").alias("key"), "doc_id", "text"), r["n"] or 0
    order = [F.col("doc_id").asc_nulls_first(), "mark"]
    held = cut(rows.select("doc_id", mark.alias("mark")).distinct().repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    firsts, at = [], 0
    for row in held.groupBy("_part").count().orderBy("_part").collect():
        firsts.append((row["_part"], at))
        at += row["count"]
    place = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    named = held.withColumn("_place", place).join(F.broadcast(rows.sparkSession.createDataFrame(firsts, "_part int, _first long")), "_part")
    keys = named.select(F.col("doc_id").alias("_id"), F.col("mark").alias("_mark"), (F.col("_first") + F.col("_place")).alias("key"))
    met = rows.join(keys, F.col("doc_id").eqNullSafe(F.col("_id")) & (mark == F.col("_mark")))
    return met.select("key", "doc_id", "text"), r["n"] or 0


def remove(docs: DataFrame, length: int = LENGTH, hot: int = HOT) -> DataFrame:
    """(doc_id, n_bytes, starts, ends, kept): the removed runs of each row and the bytes that stay."""
    keyed, size = _keyed(docs)
    listed = spans(keyed.select(F.col("key").alias("doc_id"), "text"), length, hot, size=size).groupBy(F.col("doc_id").alias("key")).agg(F.collect_list("span").alias("spans"))
    joined = keyed.join(listed, "key", "left").select("doc_id", "text", "spans")

    def run(batches):
        for part in slices(batches, "text", SLICE):
            raw, offsets = text_buffers(part.column(1))
            data = raw.tobytes()
            starts, ends, kept = [], [], []
            for r, own in enumerate(part.column(2)):
                a, b = int(offsets[r]), int(offsets[r + 1])
                if not own.is_valid:
                    starts.append([])
                    ends.append([])
                    kept.append(data[a:b])
                    continue
                lo, hi = merged(own.values.to_numpy(zero_copy_only=False))
                starts.append(lo.tolist())
                ends.append(hi.tolist())
                at, left = a, []
                for x, y in zip(lo.tolist(), hi.tolist()):
                    left.append(data[at : a + x])
                    at = a + y
                left.append(data[at:b])
                kept.append(b"".join(left))
            size = np.diff(offsets)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(size), pa.array(starts, pa.list_(pa.int64())), pa.array(ends, pa.list_(pa.int64())), pa.array(kept, pa.binary())], ["doc_id", "n_bytes", "starts", "ends", "kept"])

    return joined.mapInArrow(run, "doc_id long, n_bytes long, starts array<long>, ends array<long>, kept binary")


def op9_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove(table(spark, sf_dir, "documents"))
    n_removed = F.aggregate(F.zip_with("starts", "ends", lambda a, b: b - a), F.lit(0).cast("long"), lambda t, x: t + x)
    return found.select("doc_id", "n_bytes", n_removed.alias("n_removed"), F.size("starts").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))
