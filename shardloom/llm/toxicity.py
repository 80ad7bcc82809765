"""Severity of toxic language by cumulative-link ordinal regression.

P(grade > k) = logistic(x . w - threshold[k]): all thresholds share one weight vector.  x counts
sparse features of the whole text: its words, and the beginnings of its words (which find the
inflected forms of a stem).  The model is fitted on the driver on a bounded sample of labelled
rows; features are screened on the sample by their association with the label, so words that
say nothing have no weight, however long the text.

The labels of the tables are 0 or 1.  Grades above 1 are made from the sample itself: a toxic
text with up to MILD occurrences of strongly associated features is of grade 1, one with more
of grade 2.  A label column with more grades is used as it is.

Scoring runs once over all rows.  expected_severity is the sum of P(grade > k); a text is
rejected if P(grade > 0) is at least REJECT, which lies below a half because one or two toxic words in
a text are evidence enough, while a text without any scores near 0.

Edge cases: null and empty texts have no features, so they get what the thresholds alone say;
null labels and labels of unknown documents are not learnt from; without labelled rows of two
grades nothing can be learnt: severity is 0 and nothing is rejected; repeated documents are
scored each; extra columns stay where `reject` filters.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table
from .scan import Words, mix, slices, span_hash, words

SAMPLE = 4000  # labelled rows that the model is fitted on, at most
SAMPLE_BYTES = 64 << 20  # of text, at most
PREFIXES = (4, 5, 6)  # bytes
FEATURES = 4096
LEAST_TEXTS = 3
MILD = 2
REJECT = 0.3


def _prefix_hashes(found: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the first `size` bytes of the longer words, and which words these are."""
    longer = np.flatnonzero(found.end - found.start > size)
    return mix(span_hash(found.sums, found.start[longer], found.start[longer] + size) + np.uint64(size)), longer


def features(found: Words) -> list[tuple[np.ndarray, np.ndarray]]:
    """(hashes, number of the word): whole words, then their beginnings."""
    return [(found.hashes, np.arange(len(found.start)))] + [_prefix_hashes(found, n) for n in PREFIXES]


@dataclass
class Model:
    keys: np.ndarray  # sorted feature hashes
    weights: np.ndarray
    thresholds: np.ndarray

    def score(self, column: pa.Array) -> np.ndarray:
        """x . w of each text; a word counts with the heaviest of its features."""
        found = words(column)
        best = np.zeros(len(found.start))
        if len(self.keys):
            for hashes, which in features(found):
                spot = np.minimum(np.searchsorted(self.keys, hashes), len(self.keys) - 1)
                hit = self.keys[spot] == hashes
                at, w = which[hit], self.weights[spot[hit]]
                best[at] = np.where(np.abs(w) > np.abs(best[at]), w, best[at])
        return np.bincount(found.doc, best, minlength=len(column))

    def above(self, column: pa.Array) -> np.ndarray:
        """P(grade > k) for each text and k."""
        return _logistic(self.score(column)[:, None] - self.thresholds[None])


def _logistic(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


def cumulative_link(doc: np.ndarray, feature: np.ndarray, n_features: int, grade: np.ndarray, grades: int, steps: int = 400, rate: float = 0.1, ridge: float = 1e-3) -> tuple[np.ndarray, np.ndarray]:
    """Weights and increasing thresholds that fit the grades; (doc, feature) are the occurrences.

    The thresholds are a first value and positive gaps, so their order holds at every step of Adam.
    """
    n, k = len(grade), grades - 1
    w = np.zeros(n_features)
    share = np.array([(grade > j).mean() for j in range(k)])
    first = np.log((1 - share) / np.maximum(share, 1e-9))
    t = np.append(first[0], np.log(np.maximum(np.diff(first), 0.05)))
    p = np.append(w, t)
    m, v = np.zeros_like(p), np.zeros_like(p)
    rows = np.arange(n)
    for step in range(1, steps + 1):
        w, t = p[:n_features], p[n_features:]
        theta = np.cumsum(np.append(t[0], np.exp(t[1:])))
        x = np.bincount(doc, w[feature], minlength=n)
        edge = np.concatenate([np.ones((n, 1)), _logistic(x[:, None] - theta[None]), np.zeros((n, 1))], 1)  # P(grade >= j)
        slope = edge * (1 - edge)
        mass = np.maximum(edge[rows, grade] - edge[rows, grade + 1], 1e-12)
        dx = -(slope[rows, grade] - slope[rows, grade + 1]) / mass / n
        dtheta = np.zeros(k)
        np.add.at(dtheta, grade[grade > 0] - 1, (slope[rows, grade] / mass / n)[grade > 0])
        np.add.at(dtheta, grade[grade < k], -(slope[rows, grade + 1] / mass / n)[grade < k])
        dt = np.append(dtheta.sum(), [dtheta[j:].sum() * np.exp(t[j]) for j in range(1, k)])
        g = np.append(np.bincount(feature, dx[doc], minlength=n_features) + ridge * w / n_features**0.5, dt)
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        p = p - rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    t = p[n_features:]
    return p[:n_features], np.cumsum(np.append(t[0], np.exp(t[1:])))


def _parts(which: np.ndarray, size: int = 128):
    return np.split(which, range(size, len(which), size))


def _found(keys: np.ndarray, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the hashes among sorted keys, and whether they are there."""
    if not len(keys):
        return np.zeros(len(hashes), np.int64), np.zeros(len(hashes), bool)
    spot = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
    return spot, keys[spot] == hashes


def _distinct(texts: list[str | None], part: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(feature, text) once for each text of the part that has the feature."""
    found = words(pa.array([texts[i] for i in part], pa.string()))
    listed = features(found)
    hashes, doc = np.concatenate([h for h, _ in listed]), np.concatenate([found.doc[w] for _, w in listed])
    order = np.lexsort((hashes, doc))
    hashes, doc = hashes[order], doc[order]
    new = np.append(True, (hashes[1:] != hashes[:-1]) | (doc[1:] != doc[:-1])) if len(doc) else np.zeros(0, bool)
    return hashes[new], part[doc[new]]


def fit(texts: list[str | None], labels: list[int], mild: int = MILD, most: int = FEATURES) -> Model:
    label = np.array(labels, np.int64)
    nothing = Model(np.zeros(0, np.uint64), np.zeros(0), np.full(1, np.inf))
    if len(set(labels)) < 2:
        return nothing
    # features of the toxic texts, and in how many texts of either kind each of them is
    toxic_keys, toxic = np.unique(np.concatenate([_distinct(texts, part)[0] for part in _parts(np.flatnonzero(label > 0))]), return_counts=True)
    toxic_keys, toxic = toxic_keys[toxic > 1], toxic[toxic > 1]
    clean = np.zeros(len(toxic_keys), np.int64)
    for part in _parts(np.flatnonzero(label == 0)):
        spot, hit = _found(toxic_keys, _distinct(texts, part)[0])
        clean += np.bincount(spot[hit], minlength=len(clean))
    n1, n0 = (label > 0).sum(), (label == 0).sum()
    odds = np.log((toxic + 0.5) / (n1 - toxic + 0.5)) - np.log((clean + 0.5) / (n0 - clean + 0.5))
    error = np.sqrt(1 / (toxic + 0.5) + 1 / (n1 - toxic + 0.5) + 1 / (clean + 0.5) + 1 / (n0 - clean + 0.5))
    z = odds / error
    fit_for = np.flatnonzero((toxic + clean >= LEAST_TEXTS) & (z > 2.5) & (odds > 1.5))
    chosen = np.sort(fit_for[np.argsort(-z[fit_for], kind="stable")[:most]])
    if not len(chosen):
        return nothing
    keys, z = toxic_keys[chosen], z[chosen]
    docs, columns = [], []
    for part in _parts(np.arange(len(label))):
        found = words(pa.array([texts[i] for i in part], pa.string()))
        best, column = np.full(len(found.start), -np.inf), np.full(len(found.start), -1)
        for hashes, word in features(found):  # of the features of one word the strongest counts
            spot, hit = _found(keys, hashes)
            spot, word = spot[hit], word[hit]
            better = z[spot] > best[word]
            best[word[better]], column[word[better]] = z[spot[better]], spot[better]
        docs.append(part[found.doc[column >= 0]])
        columns.append(column[column >= 0])
    doc, column = np.concatenate(docs), np.concatenate(columns)
    grade = label
    if label.max() == 1:
        count = np.bincount(doc, minlength=len(label))
        grade = np.where(label > 0, np.where(count > mild, 2, 1), 0)
        grade = np.unique(grade, return_inverse=True)[1]
    weights, thresholds = cumulative_link(doc, column, len(chosen), grade, int(grade.max()) + 1)
    return Model(keys, weights, thresholds)


def train(docs: DataFrame, labels: DataFrame, label_col: str = "toxic", sample: int = SAMPLE, sample_bytes: int = SAMPLE_BYTES) -> Model:
    """A model from at most `sample` labels and `sample_bytes` of text, taken in the order of a hash of their ids.

    Of documents that repeat an id the smallest text counts.
    """
    known = labels.where(F.col(label_col).isNotNull() & F.col("doc_id").isNotNull()).select("doc_id", F.col(label_col).alias("_label")).distinct()
    taken = known.orderBy(F.xxhash64("doc_id"), "doc_id", "_label").limit(sample)
    texts = docs.select("doc_id", "text")
    sizes = texts.join(F.broadcast(taken), "doc_id").groupBy("doc_id", "_label").agg(F.max(F.octet_length("text")).alias("n")).orderBy(F.xxhash64("doc_id"), "doc_id", "_label").collect()
    some, left = [], sample_bytes
    for r in sizes:
        left -= r["n"] or 0
        if left < 0:
            break
        some.append((r["doc_id"], r["_label"]))
    if not some:
        return fit([], [])
    kept = docs.sparkSession.createDataFrame(some, known.schema)
    rows = texts.join(F.broadcast(kept), "doc_id").groupBy("doc_id", "_label").agg(F.min(F.coalesce("text", F.lit(""))).alias("text")).collect()
    rows.sort(key=lambda r: (r["text"], r["_label"]))
    return fit([r["text"] for r in rows], [r["_label"] for r in rows])


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, p_toxic, expected_severity, grade (the likeliest), toxic."""
    kind = dict(docs.dtypes)["doc_id"]
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for part in slices(batches, "text", 1 << 20):
            above = sent.value.above(part.column(1))
            mass = np.concatenate([np.ones((len(above), 1)), above], 1) - np.concatenate([above, np.zeros((len(above), 1))], 1)
            yield pa.RecordBatch.from_arrays(
                [part.column(0), pa.array(above[:, 0]), pa.array(above.sum(1)), pa.array(mass.argmax(1).astype(np.int32)), pa.array(above[:, 0] >= REJECT)],
                ["doc_id", "p_toxic", "expected_severity", "grade", "toxic"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, p_toxic double, expected_severity double, grade int, toxic boolean")


def reject(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of docs that are not toxic, with all their columns."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for part in slices(batches, "text", 1 << 20):
            column = part.column(part.schema.get_field_index("text"))
            yield part.filter(pa.array(sent.value.above(column)[:, 0] < REJECT))

    return docs.mapInArrow(run, docs.schema)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(docs, table(spark, sf_dir, "labels")))
