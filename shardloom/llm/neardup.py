"""Near duplicates by order min-hash, verified by banded alignment.

Words are folded as in `scan`; a text's k-mers are its runs of five words, each labelled with its
occurrence number, so that all k-mers of a text differ.  For each of SKETCHES hash functions the
two k-mers with the smallest values are taken and written down in the order they have in the
text.  Two texts with edit-like changes share such a pair with about the square of their k-mer
similarity; texts with the same words in another order don't.

Similarity is that of the aligned k-mers: c / (a + b - c) for texts of a and b k-mers of which c
are matched by a longest alignment in text order.  The alignment only looks at matches inside a
band; no alignment of the wanted similarity leaves the band.  Links are pairs of similarity 0.8
or more, classes are the connected components of links, and a class is named by its smallest
doc_id.

Steps, none of which needs a group in one task:
  1. texts with the same words are one class from the start and go on as one row;
  2. each text is compared with one leader of the buckets it lies in, namely with the one it
     shares most buckets with; verified links merge components, which settles groups of
     copies of any size in linear work;
  3. what remains are texts in buckets with more than one component.  Their k-mers are joined
     with prefix and position filters, which finds every pair that can reach the similarity.
     Of these each text first tries one of each other component; what is then still in
     different components is verified pair by pair, so no link between classes is lost.

Edge cases: texts of one to four words have no k-mers and are only linked to equal ones; texts
without words (null, empty, signs only) are linked if their bytes are equal, null being empty;
very long texts are read whole; repeated rows share their class; rows with a null id get the
class of their text, which is null if no other row has that text; different texts of one id
that are each the first of their copies are one class, compared with others by one of them; an
empty table gives no rows; extra columns stay in `keep_one`.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import commit
from .common import cut, table
from .scan import Words, mix, slices, span_hash, words

K = 5
SIMILARITY = 0.8
SKETCHES = 24
SHARED = 4  # buckets that a pair must share; at similarity 0.8 it does but for a chance below 1e-6
_STEP = np.uint64(0x9E3779B97F4A7C15)


def kmers(found: Words, k: int = K) -> tuple[np.ndarray, np.ndarray]:
    """(labelled k-mers, their document), in text order.  All k-mers of a document differ."""
    h, n = found.hashes, len(found.start)
    if n < k:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    at = np.flatnonzero(found.doc[: n - k + 1] == found.doc[k - 1 :])
    s = np.zeros(len(at), np.uint64)
    for i in range(k):
        s = (s + h[at + i]) * np.uint64(0xD6E8FEB86659FD93)
    s, doc = mix(s), found.doc[at]
    spread = s ^ mix(doc.astype(np.uint64))
    order = np.argsort(spread, kind="stable")
    ordered = spread[order]
    head = np.append(True, ordered[1:] != ordered[:-1]) if len(ordered) else np.zeros(0, bool)
    if not head.all():
        begin = np.flatnonzero(head)
        nth = np.arange(len(ordered)) - begin[np.cumsum(head) - 1]
        again = nth > 0
        spot = order[again]
        s[spot] = mix(s[spot] + nth[again].astype(np.uint64) * _STEP)
    return s, doc


def sketches(labelled: np.ndarray, doc: np.ndarray, n_docs: int, count: int = SKETCHES) -> np.ndarray:
    """Keys of shape (n_docs, count); rows of documents without k-mers are 0."""
    out = np.zeros((n_docs, count), np.uint64)
    if not len(labelled):
        return out
    head = np.append(True, doc[1:] != doc[:-1])
    begin = np.flatnonzero(head)
    which = np.cumsum(head) - 1
    own = doc[begin]
    last = np.uint64(0xFFFFFFFFFFFFFFFF)
    for j in range(count):
        v = mix(labelled ^ mix(np.uint64([j + 1]) * _STEP))
        least = np.minimum.reduceat(v, begin)
        first = np.flatnonzero(v == least[which])
        v[first] = last
        least = np.minimum.reduceat(v, begin)
        second = np.flatnonzero((v == least[which]) & (v != last))
        a = np.zeros(len(begin), np.int64)
        b = np.full(len(begin), -1)
        a[which[first]], b[which[second]] = first, second
        pair = b >= 0
        early, late = np.where(pair, np.minimum(a, b), a), np.where(pair, np.maximum(a, b), a)
        out[own, j] = mix(labelled[early] * np.uint64(3) + mix(labelled[late]) + np.uint64(j))
    return out


def digests(found: Words) -> np.ndarray:
    """Two hashes of each document's words (n_docs, 2); documents without words are hashed by their bytes."""
    n = len(found.offsets) - 1
    h = found.hashes
    count = found.per_doc()
    nth = (np.arange(len(h)) - np.repeat(np.cumsum(count) - count, count)).astype(np.uint64)
    out = np.zeros((n, 2), np.uint64)
    for i, seed in enumerate((np.uint64(1), np.uint64(2))):
        v = mix(h ^ mix((nth * np.uint64(2) + seed) * _STEP))
        total = np.append(np.zeros(1, np.uint64), np.cumsum(v))
        end = np.cumsum(count)
        out[:, i] = mix((total[end] - total[end - count]) + count.astype(np.uint64))
    bare = np.flatnonzero(count == 0)
    raw = span_hash(found.sums, found.offsets[bare], found.offsets[bare + 1])
    out[bare, 0], out[bare, 1] = mix(raw + np.uint64(7)), mix(raw ^ _STEP)
    return out


def sketch(docs: DataFrame) -> DataFrame:
    """doc_id, digest (hi, lo) of the words, and keys (null without k-mers)."""
    kind = dict(docs.dtypes)["doc_id"]

    def run(batches):
        for part in slices(batches, "text", 1 << 20):
            found = words(part.column(1))
            n = part.num_rows
            labelled, doc = kmers(found)
            keys = sketches(labelled, doc, n)
            some = np.bincount(doc, minlength=n) > 0
            d = digests(found).view(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(some) * SKETCHES).astype(np.int32)), pa.array(keys[some].view(np.int64).reshape(-1)))
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(d[:, 0].copy()), pa.array(d[:, 1].copy()), lists], ["doc_id", "hi", "lo", "keys"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, hi long, lo long, keys array<long>")


def aligned(a: np.ndarray, b: np.ndarray, least: float = SIMILARITY) -> float:
    """Similarity of two sequences of labelled k-mers by a longest alignment inside the band; 0 if it can't reach `least`."""
    if len(a) == 0 or len(b) == 0 or min(len(a), len(b)) < least * max(len(a), len(b)):
        return 0.0
    _, i, j = np.intersect1d(a, b, assume_unique=True, return_indices=True)
    order = np.argsort(i)
    i, j = i[order], j[order]
    # of a + b - c k-mers at least the share `least` is matched, so no match shifts by more than the rest
    band = int((len(a) + len(b)) * (1 - least) / (1 + least)) + 1
    j = j[np.abs(i - j) <= band]
    c = len(j)
    if c and not (j[1:] > j[:-1]).all() and c / (len(a) + len(b) - c) >= least:
        tails: list[int] = []
        for x in j.tolist():
            at = bisect_left(tails, x)
            tails[at : at + 1] = [x]
        c = len(tails)
    return c / (len(a) + len(b) - c)


def verify(pairs: DataFrame, texts: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """The pairs (a, b) whose texts (id, text) are similar."""
    both = pairs.join(texts.select(F.col("id").alias("b"), F.col("text").alias("tb")), "b").join(texts.select(F.col("id").alias("a"), F.col("text").alias("ta")), "a").select("a", "b", "ta", "tb")

    def run(batches):
        for part in slices(batches, "ta", 1 << 19):
            sides = []
            for c in (2, 3):
                labelled, doc = kmers(words(part.column(c)))
                sides.append((labelled, np.searchsorted(doc, np.arange(part.num_rows + 1))))
            (x, i), (y, j) = sides
            good = [aligned(x[i[r] : i[r + 1]], y[j[r] : j[r + 1]], least) >= least for r in range(part.num_rows)]
            yield part.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    return both.mapInArrow(run, "a long, b long")


def components(edges: DataFrame) -> DataFrame:
    """(node, label): the smallest node connected to each node of the edges (a, b).

    Each round takes the smallest label among the neighbours and then the label of that label,
    so paths are halved; labels are kept in the shared folder after each round.
    """
    links = cut(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = cut(links.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("label")).select(F.col("a").alias("node"), "label"))
    while True:
        seen = links.join(labels, links["b"] == labels["node"]).groupBy("a").agg(F.min("label").alias("near"))
        stepped = labels.join(seen, labels["node"] == seen["a"]).select("node", F.col("label").alias("was"), F.least("label", "near").alias("via"))
        jump = labels.select(F.col("node").alias("via"), F.col("label").alias("far"))
        new = cut(stepped.join(jump, "via").select("node", "was", F.least("via", "far").alias("label")))
        changed = new.where("label <> was").limit(1).count()
        labels = new.select("node", "label")
        if not changed:
            return labels


def _named(ids: DataFrame, labels: DataFrame | None, col: str = "id", out: str = "part") -> DataFrame:
    """ids with the component of a column; a node without a label is one by itself."""
    if labels is None:
        return ids.withColumn(out, F.col(col))
    return ids.join(labels.select(F.col("node").alias(col), F.col("label").alias("_label")), col, "left").withColumn(out, F.coalesce("_label", col)).drop("_label")


def _merge(labels: DataFrame | None, links: DataFrame) -> DataFrame | None:
    """Labels after more links (a, b): components of components, so the work is that of the new links."""
    if links.limit(1).count() == 0:
        return labels
    if labels is None:
        return components(links)
    over = _named(_named(links, labels, "a", "x"), labels, "b", "y").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    up = components(over)
    known = labels.join(up.select(F.col("node").alias("label"), F.col("label").alias("top")), "label", "left").select("node", F.coalesce("top", "label").alias("label"))
    lone = up.join(labels.select("node"), "node", "left_anti")
    return cut(known.unionByName(lone))


def _open(bands: DataFrame, labels: DataFrame | None) -> DataFrame:
    """(id, part): texts in SHARED buckets or more that hold more than one component, and their component."""
    named = _named(bands, labels)
    keys = named.groupBy("key").agg(F.min("part").alias("p"), F.max("part").alias("q")).where("p <> q").select("key")
    return named.join(keys, "key").groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.min("part").alias("part")).where(F.col("n") >= SHARED).select("id", "part")


def _proposals(bands: DataFrame, weights: DataFrame) -> DataFrame:
    """(a, b): each text with one leader of its buckets, namely with the one it shares most buckets with.

    A bucket is led by its heaviest text, which is the one that others were made from if copies
    have changes of their own; by the next heaviest; and by that with the smallest id.
    """
    heavy = bands.join(weights, "id").select("key", "id", F.struct("weight", (-F.col("id")).alias("no")).alias("w"))
    first = heavy.groupBy("key").agg(F.max("w").alias("x"), F.min("id").alias("z"))
    led = heavy.join(first, "key")
    second = led.where(F.col("w") != F.col("x")).groupBy("key").agg(F.max("w").alias("y"))
    met = led.join(second, "key")
    leads = F.array_distinct(F.filter(F.array(-F.col("x.no"), -F.col("y.no"), "z"), lambda lead: lead != F.col("id")))
    pairs = met.select("id", F.explode(leads).alias("lead")).groupBy("id", "lead").agg(F.count(F.lit(1)).alias("n"))
    best = pairs.groupBy("id").agg(F.max(F.struct("n", (-F.col("lead")).alias("no"))).alias("best"))
    return best.select(F.least("id", -F.col("best.no")).alias("a"), F.greatest("id", -F.col("best.no")).alias("b")).distinct()


def _remaining(open_ids: DataFrame, texts: DataFrame) -> DataFrame:
    """Pairs (a, b) of different components that may reach 0.8 among the texts open_ids (id, part).

    A join of sets with prefix and position filters, which loses no pair.  A k-mer that no other
    component has can't be matched, so it only counts against its text.  The others are ordered
    from rare to common; of two similar texts the smaller one's first ninth and the larger
    one's first fifth have a k-mer in common.
    """

    def run(batches):
        for part in slices(batches, "text", 1 << 20):
            labelled, doc = kmers(words(part.column(2)))
            n = np.bincount(doc, minlength=part.num_rows)
            at = pa.array(doc)
            yield pa.RecordBatch.from_arrays([part.column(0).take(at), part.column(1).take(at), pa.array(n[doc]), pa.array(labelled.view(np.int64))], ["id", "part", "n", "kmer"])

    each = commit(texts.join(open_ids, "id").select("id", "part", "text").mapInArrow(run, "id long, part long, n long, kmer long"), name="kmers")
    useful = each.groupBy("kmer").agg(F.count(F.lit(1)).alias("df"), F.min("part").alias("p"), F.max("part").alias("q")).where("p <> q").select("kmer", "df")
    own = Window.partitionBy("id")
    met = each.join(useful, "kmer")
    placed = met.withColumns({"c": F.count(F.lit(1)).over(own), "r": F.row_number().over(own.orderBy("df", "kmer")), "last": F.collect_list("kmer").over(own.orderBy("df", "kmer").rowsBetween(-8, -1))})
    placed = placed.where(F.col("c") * 5 >= F.col("n") * 4).withColumn("pos", F.col("n") - F.col("c") + F.col("r"))
    first = cut(placed.where(F.col("pos") <= F.col("n") - F.floor((4 * F.col("n") + 4) / 5) + 1).select("id", "part", "n", "kmer", "pos", "last"))
    x, y = first.alias("x"), first.where(F.col("pos") <= F.col("n") - F.floor((8 * F.col("n") + 8) / 9) + 1).alias("y")
    fits = (
        (F.col("x.part") != F.col("y.part"))
        & ((F.col("x.n") > F.col("y.n")) | (F.col("x.n") == F.col("y.n")) & (F.col("x.id") != F.col("y.id")))
        & (F.col("y.n") * 5 >= F.col("x.n") * 4)
        & ~F.arrays_overlap("x.last", "y.last")  # then the pair is found at an earlier k-mer
        & (9 * (1 + F.least(F.col("x.n") - F.col("x.pos"), F.col("y.n") - F.col("y.pos"))) >= 4 * (F.col("x.n") + F.col("y.n")))
    )
    found = x.join(y, (F.col("x.kmer") == F.col("y.kmer")) & fits)
    return found.select(F.least("x.id", "y.id").alias("a"), F.greatest("x.id", "y.id").alias("b")).distinct()


def classes(docs: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """(doc_id, class_id, copy_of): copy_of is the smallest id with the same words."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    rows = cut(sketch(docs))
    reps = cut(rows.groupBy("hi", "lo").agg(F.min("doc_id").alias("rep"), F.first("keys").alias("keys")))
    known = reps.where(F.col("keys").isNotNull() & F.col("rep").isNotNull())
    keyed = known.select(F.col("rep").alias("id"), F.posexplode("keys").alias("j", "k")).select("id", F.xxhash64("j", "k").alias("key"))
    buckets = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    bands = cut(keyed.join(buckets, "key"))
    # the texts that share a bucket with another: the only time that texts are dealt anew
    near = bands.select(F.col("id").alias("doc_id")).distinct()
    texts = commit(docs.join(near, "doc_id").groupBy(F.col("doc_id").alias("id")).agg(F.min("text").alias("text")), name="near")
    labels = None
    weights = bands.groupBy("id").agg(F.sum("n").alias("weight"))
    labels = _merge(None, cut(verify(_proposals(bands.select("key", "id"), weights), texts, least)))
    rest = cut(_remaining(cut(_open(bands.select("key", "id"), labels)), texts))
    # one pair for each text and component first; what these merge needs no more pairs
    sided = _named(_named(rest, labels, "a", "x"), labels, "b", "y")
    one = sided.groupBy("a", "y").agg(F.min("b").alias("b")).select("a", "b")
    labels = _merge(labels, cut(verify(one, texts, least)))
    left = _named(_named(rest.join(one, ["a", "b"], "left_anti"), labels, "a", "x"), labels, "b", "y").where("x <> y").select("a", "b")
    labels = _merge(labels, cut(verify(left, texts, least)))
    if labels is None:
        named = reps.select("hi", "lo", F.col("rep").alias("copy_of"), F.col("rep").alias("class_id"))
    else:
        named = reps.join(labels, reps["rep"] == labels["node"], "left").select("hi", "lo", F.col("rep").alias("copy_of"), F.coalesce("label", "rep").alias("class_id"))
    return rows.select("doc_id", "hi", "lo").join(named, ["hi", "lo"]).select("doc_id", "class_id", "copy_of")


def keep_one(docs: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """docs with one row of each class: that with the class's own id (one of them, if rows repeat).  Rows with a null id all stay."""
    kept = classes(docs, least).where("doc_id = class_id").select("doc_id").distinct()
    one = docs.join(kept, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(*docs.columns)
    return one.unionByName(docs.where(F.col("doc_id").isNull()))


def op2_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents"))
