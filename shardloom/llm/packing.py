"""Packing of token sequences by minimum bin slack.

Every document becomes the ids of a public byte-level BPE and one end id.  Whole windows are
cut off its front; what remains is shorter than a window.  The remainders are counted by
length, so that the packing problem has at most window - 1 numbers whatever the corpus.  For
each window a bitset subset-sum programme over those counts finds the fill closest to the
capacity, and the counts are tracked back from it.  A fill is repeated for as many windows as
the counts allow before the next is sought, so their number is bounded by the lengths and
not by the documents.  Pieces of one length are interchangeable: a distributed rank within
the length tells each of them its window and offset.

Edge cases: a null or empty text is the single end id; repeated rows are packed each; an
empty table gives no rows; a text of any length is cut into pieces; further columns are
ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bpe import encoder
from .common import cut, table
from .scan import slices

WINDOW = 2048
END = 1


def pieces(docs: DataFrame, vocabulary: str, window: int = WINDOW, end: int = END, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Pieces of at most `window` ids: id, start, length, CRC-32 of the ids, ids of the document, and the ids themselves on request."""
    source = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kind = dict(source.dtypes)["doc_id"]
    schema = f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<int>" * with_ids

    def run(batches):
        encode = encoder(vocabulary, added=True)
        for part in slices(batches, "text", 2 << 20):
            ids, ends = encode(part.column(1))
            n = np.diff(ends, prepend=0) + 1
            flat = np.full(int(n.sum()), end, "<u4")
            spots = np.cumsum(n)
            keep = np.ones(len(flat), bool)
            keep[spots - 1] = False
            flat[keep] = ids
            count = -(-n // window)
            doc = np.repeat(np.arange(len(n)), count)
            nth = np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count)
            start = nth * window
            length = np.minimum(window, n[doc] - start)
            first = (spots - n)[doc] + start
            view = memoryview(flat).cast("B")
            crc = np.fromiter((zlib.crc32(view[4 * a : 4 * (a + b)]) for a, b in zip(first.tolist(), length.tolist())), np.int64, len(doc))
            columns = [part.column(0).take(pa.array(doc)), pa.array(start), pa.array(length), pa.array(crc), pa.array(n[doc])]
            names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
            if with_ids:
                columns.append(pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(length)).astype(np.int32)), pa.array(flat.astype(np.int32))))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(columns, names)

    return source.mapInArrow(run, schema)


def fill(counts: dict[int, int], capacity: int) -> dict[int, int]:
    """The multiset of lengths, within the counts, whose sum comes closest to the capacity from below.

    Bit s of a set says that some choice from the lengths seen so far sums to s.  Copies of a
    length are taken in packs of 1, 2, 4, ..., so each length costs a few shifts.
    """
    full = (1 << (capacity + 1)) - 1
    reach, packs = 1, []
    for length in sorted((x for x, n in counts.items() if n and x <= capacity), reverse=True):
        left, pack = min(counts[length], capacity // length), 1
        while left:
            pack = min(pack, left)
            packs.append((length, pack, reach))
            reach |= (reach << (length * pack)) & full
            left -= pack
            pack *= 2
        if reach >> capacity:
            break
    at, taken = reach.bit_length() - 1, {}
    for length, pack, before in reversed(packs):
        if not before >> at & 1:
            taken[length] = taken.get(length, 0) + pack
            at -= length * pack
    return taken


def patterns(counts: dict[int, int], capacity: int) -> list[tuple[dict[int, int], int]]:
    """Fills and how often each is used; the longest remaining length is in each, so every fill uses up at least one length."""
    left, out = {k: v for k, v in counts.items() if v}, []
    while left:
        longest = max(left)
        rest = dict(left)
        rest[longest] -= 1
        chosen = fill(rest, capacity - longest)
        chosen[longest] = chosen.get(longest, 0) + 1
        times = min(left[k] // n for k, n in chosen.items())
        out.append((chosen, times))
        for k, n in chosen.items():
            left[k] -= n * times
            if not left[k]:
                del left[k]
    return out


def place(cut_pieces: DataFrame, window: int = WINDOW, spread: int | None = None) -> DataFrame:
    """Adds sequence_id and offset.  The driver gets one count for each length below the window.

    Pieces of one length are ranked in `spread` parts, by default some for each shuffle partition, so whole windows are many tasks.
    """
    spark = cut_pieces.sparkSession
    spread = spread or max(64, 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    bucket = F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(spread)).cast("int")
    held = cut(cut_pieces.withColumn("_bucket", bucket))
    tallied = held.groupBy("length", "_bucket").count()
    counts = {r["length"]: r["n"] for r in tallied.groupBy("length").agg(F.sum("count").alias("n")).collect()}
    whole = counts.pop(window, 0)
    rows, base = [(window, 0, whole, 0, 1, 0)] if whole else [], whole
    used: dict[int, int] = {}
    for chosen, times in patterns(counts, window):
        offset = 0
        for length, n in sorted(chosen.items(), reverse=True):
            first = used.get(length, 0)
            rows.append((length, first, first + n * times, base, n, offset))
            used[length] = first + n * times
            offset += length * n
        base += times
    runs = spark.createDataFrame(rows, "length long, _from long, _to long, _base long, _each long, _offset long")
    before = F.coalesce(F.sum("count").over(Window.partitionBy("length").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    firsts = tallied.select("length", "_bucket", before.alias("_first"))
    rank = F.row_number().over(Window.partitionBy("length", "_bucket").orderBy("doc_id", "start", "ids_crc32")) - 1
    ranked = held.withColumn("_rank", rank).join(firsts, ["length", "_bucket"]).withColumn("_rank", F.col("_rank") + F.col("_first"))
    # one row of _spans for each length, so the join stays an equi-join and makes no more rows
    spans = runs.groupBy("length").agg(F.array_sort(F.collect_list(F.struct("_from", "_to", "_base", "_each", "_offset"))).alias("_spans"))
    found = F.element_at(F.filter("_spans", lambda s: (F.col("_rank") >= s["_from"]) & (F.col("_rank") < s["_to"])), 1)
    nth = F.col("_rank") - F.col("_at._from")
    return (
        ranked.join(F.broadcast(spans), "length")
        .withColumn("_at", found)
        .withColumn("sequence_id", F.col("_at._base") + F.floor(nth / F.col("_at._each")))
        .withColumn("offset", F.col("_at._offset") + nth % F.col("_at._each") * F.col("length"))
        .select(*cut_pieces.columns, "sequence_id", "offset")
    )


def pack(docs: DataFrame, vocabulary: str | None = None, window: int = WINDOW, end: int = END, with_ids: bool = True) -> DataFrame:
    from shardloom import _tokenizer_assets

    return place(pieces(docs, vocabulary or _tokenizer_assets.path("byte_bpe_50k.json"), window, end, with_ids=with_ids), window)


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"), with_ids=False)
