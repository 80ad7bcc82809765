"""Benchmark decontamination with an FM-index for each training shard.

Words are maximal runs of ASCII letters, digits and bytes from 0x80, with A-Z in lower case.
A window is `width` consecutive words of an item; a shorter item is one window.  A shard is a
stretch of a partition of bounded size.  Its words are numbered by the items' vocabulary.
Words outside it end a run, and runs shorter than the shortest window hold no window, so the
index is built over the other runs, which are few in clean text.  Windows are searched
backward through the ranks of a wavelet matrix, their occurrences are located from sampled
suffix positions, and the words they cover are merged into removal spans.

Items travel in chunks of bounded size; a shard is searched for all chunks, one after another,
and hit words are united, so results don't depend on the size of a chunk.

Edge cases: a null text has no words; an item without words has no windows; repeated items
and items with equal windows all count; a null item_id is named "null"; repeated documents
are separate rows; a document of any length is searched whole; empty tables give no rows
(documents) or no hits (items); further columns are kept by `clean`.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table
from .fmindex import FMIndex
from .scan import Words, slices, words

WIDTH = 10
SHARD_BYTES = 8 << 20
ITEM_BYTES = 64 << 20


class Phrases:
    """The windows of benchmark items: rows of word numbers for each width, and the items of each."""

    def __init__(self, ids: list[str], texts: list[str | None], width: int):
        found = words(pa.array(texts, pa.string()))
        hashes, per_doc = found.hashes, found.per_doc()
        self.ids = sorted(set(ids))
        named = {x: i for i, x in enumerate(self.ids)}
        self.vocabulary = np.unique(hashes)
        number = np.searchsorted(self.vocabulary, hashes) + 1
        by_width: dict[int, dict[tuple, set]] = {}
        ends = np.cumsum(per_doc)
        for item, end, n in zip(ids, ends.tolist(), per_doc.tolist()):
            own = number[end - n : end].tolist()
            w = min(width, n)
            for i in range(n - w + 1 if n else 0):
                by_width.setdefault(w, {}).setdefault(tuple(own[i : i + w]), set()).add(named[item])
        self.groups = []
        for w, rows in sorted(by_width.items()):
            owners = [sorted(x) for x in rows.values()]
            size = np.array([len(x) for x in owners])
            self.groups.append((w, np.array(list(rows), np.int64), np.concatenate(owners), np.append(0, np.cumsum(size))))
        self.shortest = min(by_width, default=0)


def _spread(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... size[0] numbers, then those of the next."""
    total = np.cumsum(size)
    return np.repeat(start - (total - size), size) + np.arange(total[-1] if len(total) else 0)


class Shard:
    """Runs of item words of many documents, until they are searched together."""

    def __init__(self, phrases: Phrases):
        self.phrases, self.docs = phrases, 0
        self.symbols, self.doc, self.nth, self.start, self.end = [], [], [], [], []

    def add(self, found: Words) -> None:
        p = self.phrases
        if len(found.start) and p.shortest:
            spot = np.minimum(np.searchsorted(p.vocabulary, h := found.hashes), len(p.vocabulary) - 1)
            known = p.vocabulary[spot] == h
            new_run = np.append(True, (found.doc[1:] != found.doc[:-1]) | ~known[:-1]) | ~known
            run = np.cumsum(new_run) - 1
            size = np.bincount(run[known], minlength=run[-1] + 1)
            keep = known & (size[run] >= p.shortest)
            run, at = run[keep], np.flatnonzero(keep)
            gap = np.append(run[1:] != run[:-1], True) if len(run) else np.zeros(0, bool)
            # a separator after each run
            place = np.arange(len(at)) + np.append(0, np.cumsum(gap))[:-1]
            total = len(at) + int(gap.sum())
            for part, values in ((self.symbols, spot[at] + 1), (self.doc, found.doc[at] + self.docs), (self.nth, at), (self.start, found.start[at] - found.offsets[found.doc[at]]), (self.end, found.end[at] - found.offsets[found.doc[at]])):
                full = np.zeros(total, np.int64)
                full[place] = values
                part.append(full)
        self.docs += len(found.offsets) - 1

    def search(self) -> tuple[np.ndarray, list[tuple[int, str]]]:
        """Hit words (document, number of the word in its slice, start and end byte), and (document, item) pairs."""
        empty = np.zeros(0, np.int64)
        symbols, doc, nth, start, end = (np.concatenate(x) if x else empty for x in (self.symbols, self.doc, self.nth, self.start, self.end))
        covered = np.zeros(len(symbols) + 1, np.int64)
        pairs = [empty]
        if len(symbols):
            index = FMIndex(symbols)
            for width, rows, owners, bounds in self.phrases.groups:
                low, high = index.search(rows)
                hit = np.flatnonzero(high > low)
                for part in np.array_split(hit, max(1, int((high - low)[hit].sum()) >> 22)):
                    count = (high - low)[part]
                    place = index.locate(_spread(low[part], count))
                    np.add.at(covered, place, 1)
                    np.add.at(covered, place + width, -1)
                    window = np.repeat(part, count)
                    size = bounds[window + 1] - bounds[window]
                    pairs.append(np.unique(np.repeat(doc[place], size) * len(self.phrases.ids) + owners[_spread(bounds[window], size)]))
        at = np.flatnonzero(np.cumsum(covered)[:-1] > 0)
        item_doc, item = np.divmod(np.unique(np.concatenate(pairs)), max(1, len(self.phrases.ids)))
        return np.stack([doc[at], nth[at], start[at], end[at]], 1), [(d, self.phrases.ids[i]) for d, i in zip(item_doc.tolist(), item.tolist())]


@dataclass
class Hits:
    """What all chunks of items have found in one shard of text: words and hit words of each document, its items, and its spans."""

    n_words: np.ndarray
    n_hit: np.ndarray
    items: list[tuple[int, str]]
    doc: np.ndarray
    start: np.ndarray
    end: np.ndarray


def _hits(n_words: np.ndarray, shards: list[Shard]) -> Hits:
    """Hit words of all chunks together, so nothing depends on how the items are cut into chunks."""
    words_hit, items = [np.zeros((0, 4), np.int64)], set()
    for shard in shards:
        hit, pairs = shard.search()
        words_hit.append(hit)
        items.update(pairs)
    hit = np.unique(np.concatenate(words_hit), axis=0)
    doc, nth, start, end = hit.T
    # words that follow each other in the text make one span
    goes_on = np.append(False, (nth[1:] == nth[:-1] + 1) & (doc[1:] == doc[:-1])) if len(doc) else np.zeros(0, bool)
    first = np.flatnonzero(~goes_on)
    last = np.append(first[1:], len(doc)) - 1 if len(first) else first
    return Hits(n_words, np.bincount(doc, minlength=len(n_words)), sorted(items), doc[first], start[first], end[last])


def _items(benchmark: DataFrame, limit: int) -> list[tuple[list, list]]:
    """Items in chunks of at most `limit` bytes of text (or one item).  The benchmark is a stated query set; it is held by the driver."""
    chunks, size = [([], [])], 0
    for row in benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("null")).alias("id"), "text").toLocalIterator():
        own = len((row["text"] or "").encode())
        size += own
        if size > limit and chunks[-1][0]:
            chunks.append(([], []))
            size = own
        chunks[-1][0].append(row["id"])
        chunks[-1][1].append(row["text"])
    return chunks


def _searched(batches, sent: list, width: int, limit: int):
    """(batches of a shard of text, its hits), one after another."""
    chunks = [Phrases(*x.value, width) for x in sent]
    held, n_words, size, shards = [], [], 0, [Shard(p) for p in chunks]
    for part in slices(batches, "text"):
        column = part.column(part.schema.get_field_index("text"))
        found = words(column)
        for shard in shards:
            shard.add(found)
        n_words.append(found.per_doc())
        held.append(part)
        size += pc.sum(pc.binary_length(column)).as_py() or 0
        if size >= limit:
            yield held, _hits(np.concatenate(n_words), shards)
            held, n_words, size, shards = [], [], 0, [Shard(p) for p in chunks]
    if held:
        yield held, _hits(np.concatenate(n_words), shards)


def _broadcast(docs: DataFrame, benchmark: DataFrame, item_bytes: int) -> list:
    return [docs.sparkSession.sparkContext.broadcast(x) for x in _items(benchmark, item_bytes)]


def find(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, shard_bytes: int = SHARD_BYTES, item_bytes: int = ITEM_BYTES) -> DataFrame:
    """doc_id, n_words, n_hit, item_ids (sorted strings), and spans: byte offsets of what is to be removed.  One pass over the documents."""
    kind = dict(docs.dtypes)["doc_id"]
    sent = _broadcast(docs, benchmark, item_bytes)

    def run(batches):
        for held, hits in _searched(batches, sent, width, shard_bytes):
            n = len(hits.n_words)
            lists = lambda which, values: pa.ListArray.from_arrays(pa.array(np.searchsorted(which, np.arange(n + 1)).astype(np.int32)), values)
            spans = pa.StructArray.from_arrays([pa.array(hits.start), pa.array(hits.end)], ["start", "end"])
            own = pa.concat_arrays([b.column(0) for b in held])
            item_doc, names = np.array([d for d, _ in hits.items], np.int64), pa.array([x for _, x in hits.items], pa.string())
            yield pa.RecordBatch.from_arrays([own, pa.array(hits.n_words), pa.array(hits.n_hit), lists(item_doc, names), lists(hits.doc, spans)], ["doc_id", "n_words", "n_hit", "item_ids", "spans"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_words long, n_hit long, item_ids array<string>, spans array<struct<start: long, end: long>>")


def without(raw: bytes, starts: list[int], ends: list[int]) -> bytes:
    """raw without the spans; what stays is joined by one blank where a span was cut out of its middle."""
    kept, at = [], 0
    for a, b in zip(starts, ends):
        kept.append(raw[at:a])
        at = b
    kept.append(raw[at:])
    return b" ".join(x for x in (y.strip(b" ") for y in kept) if x)


def clean(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, shard_bytes: int = SHARD_BYTES, item_bytes: int = ITEM_BYTES) -> DataFrame:
    """docs with the spans cut out of text, and n_chars to match; every row and column stays.  All items are searched in the text as it came."""
    sent = _broadcast(docs, benchmark, item_bytes)

    def run(batches):
        for held, hits in _searched(batches, sent, width, shard_bytes):
            first = 0
            for b in held:
                spot = b.schema.get_field_index("text")
                lo, hi = np.searchsorted(hits.doc, [first, first + b.num_rows])
                if hi > lo:
                    column = b.column(spot).to_pylist()
                    for d in np.unique(hits.doc[lo:hi]):
                        i, j = np.searchsorted(hits.doc, [d, d + 1])
                        column[d - first] = without(column[d - first].encode(), hits.start[i:j].tolist(), hits.end[i:j].tolist()).decode("utf-8", "ignore")
                    b = b.set_column(spot, "text", pa.array(column, b.schema.field(spot).type))
                    if (c := b.schema.get_field_index("n_chars")) >= 0:
                        b = b.set_column(c, "n_chars", pc.utf8_length(b.column(spot)).cast(b.schema.field(c).type))
                first += b.num_rows
                yield b

    return docs.mapInArrow(run, docs.schema)


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("item_ids").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", F.array_sort("item_ids")), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


OP8_SQL = r"""
WITH iw AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark
), win AS (
  SELECT DISTINCT item_id, least(10, len(ws)) AS n, ws[s : s + least(10, len(ws)) - 1] AS g
  FROM iw, unnest(range(1, len(ws) - least(10, len(ws)) + 2)) AS t(s) WHERE len(ws) > 0
), docs AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents
), grams AS (
  SELECT doc_id, s, n, ws[s : s + n - 1] AS g FROM docs, (SELECT DISTINCT n FROM win) AS k, unnest(range(1, len(ws) - n + 2)) AS t(s) WHERE len(ws) >= n
), occ AS (
  SELECT g.doc_id, g.s, g.n, w.item_id FROM grams g JOIN win w ON g.n = w.n AND g.g = w.g
), hit AS (
  SELECT doc_id, count(DISTINCT p)::BIGINT AS n_hit FROM occ, unnest(range(s, s + n)) AS t(p) GROUP BY doc_id
), items AS (
  SELECT doc_id, count(DISTINCT item_id)::BIGINT AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM occ GROUP BY doc_id
)
SELECT d.doc_id, len(d.ws)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM docs d LEFT JOIN hit USING (doc_id) LEFT JOIN items USING (doc_id)
"""
