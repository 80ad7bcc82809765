"""Rows that ids, ranges and sizes don't usually have: each case has a result."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from shardloom.llm import decontaminate, html, neardup, packing, pii, sharding, substrings, topk, toxicity

from .test_operators import brute_removed

VECTORS = "vec_id long, embedding array<double>"


def test_large_components_take_part(spark):
    rows = [(0, [3.0e9, 0.0]), (1, [1.0, 2.0]), (2, [-2.5e9, 1.0]), (3, [float("inf"), 1.0]), (4, [float("nan"), 1.0]), (5, None), (6, [None, 1.0]), (50, [1.0e3, -1.0])]
    q = topk.quantised(spark.createDataFrame(rows, VECTORS), "vec_id", "embedding")
    got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in topk.search(q, q.where("vec_id = 50"), block=2).collect()}
    v = {i: [int(256 * x // 1) for x in e] for i, e in rows if i in (0, 1, 2, 50)}
    best = sorted(((sum(a * b for a, b in zip(v[50], v[i])), -i) for i in (0, 1, 2)), reverse=True)
    assert got == {(50, k + 1): (-i, s) for k, (s, i) in enumerate(best)}


def test_numbers_beyond_64_bits_fail(spark):
    wide = topk.quantised(spark.createDataFrame([(0, [1.0e30])], VECTORS), "vec_id", "embedding")
    with pytest.raises(Exception, match="beyond 64 bits"):
        wide.collect()
    q = topk.quantised(spark.createDataFrame([(0, [1.0e13]), (1, [1.0e13])], VECTORS), "vec_id", "embedding")
    with pytest.raises(Exception, match="beyond 64 bits"):
        topk.search(q, q).collect()


@pytest.mark.parametrize("size", [10, 64 << 20])
def test_items_of_any_number_of_chunks(spark, size):
    rows = [(None, "a b c d e f g h i j k"), (None, "x b c d e f g h i j k l"), (1, "nothing"), (1, "b c d e f g h i j k"), (2, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    items = spark.createDataFrame([(1, "a b c d e f g h i j"), (2, "c d e f g h i j k l"), (3, "nothing")], "item_id long, text string")
    got = decontaminate.find(docs, items, item_bytes=size).collect()
    assert Counter((r["doc_id"], r["n_words"], r["n_hit"], tuple(r["item_ids"])) for r in got) == Counter([(None, 11, 10, ("1",)), (None, 12, 10, ("2",)), (1, 1, 1, ("3",)), (1, 10, 0, ()), (2, 0, 0, ())])
    clean = decontaminate.clean(docs, items, item_bytes=size).collect()
    assert Counter((r["doc_id"], r["text"]) for r in clean) == Counter([(None, "k"), (None, "x b"), (1, ""), (1, "b c d e f g h i j k"), (2, None)])


def test_texts_without_an_id_of_their_own(spark):
    rng = random.Random(5)
    base = "".join(rng.choice("abcdefgh ") for _ in range(400))
    rows = [(None, base[:120]), (None, base[50:400] + "x" * 50), (7, base), (7, "y" + base[200:]), (7, base), (9, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    order = {r["text"]: r["m"] for r in df.select("text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("m")).collect()}
    keys = sorted({(-1 if i is None else i, order[t], t) for i, t in rows}, key=lambda x: x[:2])
    removed = brute_removed({k: t for k, (_, _, t) in enumerate(keys)}, 100)
    expected = Counter()
    for i, t in rows:
        mask = removed[keys.index((-1 if i is None else i, order[t], t))]
        raw = np.frombuffer((t or "").encode(), np.uint8)
        expected[i, len(raw), hashlib.sha256(raw[~mask].tobytes()).hexdigest()] += 1
    got = Counter((r["doc_id"], r["n_bytes"], hashlib.sha256(bytes(r["kept"])).hexdigest()) for r in substrings.remove(df).collect())
    assert got == expected


def test_alignment_in_linear_memory(monkeypatch):
    rng = np.random.default_rng(3)
    pairs = [(rng.integers(0, k, int(rng.integers(0, 60))), rng.integers(0, k, int(rng.integers(0, 60)))) for k in (2, 5, 30) for _ in range(40)]
    whole = [int(html.lcs(a, b).sum()) for a, b in pairs]
    monkeypatch.setattr(html, "_CELLS", 16)
    for (a, b), n in zip(pairs, whole):
        keep = html.lcs(a, b)
        it = iter(b.tolist())
        assert keep.sum() == n and all(any(x == y for y in it) for x in a[keep].tolist())
    big = np.arange(100_000)
    assert html.lcs(big, big[::-1].copy()[:50]).sum() == 1


def test_shards_of_rows_that_look_alike(spark):
    rows = [(1, "a", 5, 6), (1, "a", 5, 7), (1, "b", 5, 8), (None, "a", 5, 9), (None, None, 5, 9)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _id int, size int")
    out = sharding.assign(df, 2)
    assert out.columns == [*df.columns, "shard", "slot"]
    got = out.collect()
    assert Counter(tuple(r)[:4] for r in got) == Counter(rows) and len({(r["shard"], r["slot"]) for r in got}) == 5


def test_clashing_names_in_the_pipeline_operators(spark):
    df = spark.createDataFrame([(1, "write to anna.b@mail.org now", 3, 4, 5), (2, None, 3, 4, 5)], "doc_id long, text string, _m int, _id int, n_chars long")
    out = pii.replace(df, "k")
    assert out.columns == df.columns and out.where("_m = 3").count() == 2
    kept = neardup.keep_one(df)
    assert kept.columns == df.columns and kept.count() == 2


def test_surrogates_of_short_values_move_and_stay_apart(spark):
    signs = "abcdefghijklmnopqrstuvwxyz0123456789"
    values = [f"{x}@mail6.example.com" for x in [*signs, *(a + b for a in signs for b in signs)]] + [f"Mr {x} " for x in ("Xu", "Li", "Bo", "Ng")]
    df = spark.createDataFrame(list(enumerate(values)), "doc_id int, text string")
    for key in ("k", "another", "third"):
        new = {r["doc_id"]: r["text"] for r in pii.replace(df, key).collect()}
        assert all(new[i] != v for i, v in enumerate(values))
        assert len(set(new.values())) == len(values)
        assert pii.collisions(df, key).count() == 0


def test_surrogates_of_accounts_and_names(spark):
    texts = ["pay DE89 3704 0044 0532 0130 00 today", "pay DE88370400440532013000", "John Smith met Herr Ñandú Ðorić", "mail a@mail.example.com"]
    got = [r["text"] for r in pii.replace(spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string"), "k").orderBy("doc_id").collect()]

    def valid(x):
        x = x.replace(" ", "")
        return int("".join(str(int(c, 36)) for c in x[4:] + x[:4])) % 97 == 1

    assert valid(got[0][4:31]) and got[0][4:6] == "DE" and got[0][4:31] != texts[0][4:31]
    assert not valid(got[1][4:])
    first, last, *_ = got[2].split()
    assert first in pii.GIVEN["latin", "m"] and first != "John" and last != "Smith"
    assert "andú" not in got[2] and "orić" not in got[2]
    assert got[3] != texts[3] and got[3].endswith("@mail.example.com")


def test_distinct_values_stay_distinct(spark):
    rng = random.Random(1)
    names = {f"Mr {a} {b}" for a in ["Hugo", "Hago", "Hegi", "Leon", "Lian", "Paul", "Poul", "Kart", "Karl"] for b in ["Alba", "Albe", "Corte"]} | {f"{''.join(rng.choice('abe') for _ in range(rng.randint(1, 3)))}@x.org" for _ in range(60)}
    df = spark.createDataFrame([(i, f"see {x} there") for i, x in enumerate(sorted(names))], "doc_id long, text string")
    new = [r["text"] for r in pii.replace(df, pii.choose_key(df)).collect()]
    assert len(set(x.lower() for x in new)) == len(names)


def test_a_sample_is_bounded_in_bytes_and_settled(spark):
    docs = spark.createDataFrame([(i, f"{'vile' if i % 2 else 'kind'} words {i % 5} " * 3) for i in range(60)] * 2 + [(1, "another text of one")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)], "doc_id long, toxic int")
    a, b = toxicity.train(docs, labels), toxicity.train(docs.repartition(7), labels.repartition(3))
    assert (a.keys == b.keys).all() and (a.weights == b.weights).all() and len(a.keys)
    assert len(toxicity.train(docs, labels, sample_bytes=10).keys) == 0


def test_scores_of_each_text_by_plain_loops(spark, sf):
    """Toxicity: the model's weights, applied word by word in Python."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    weight = dict(zip(model.keys.tolist(), model.weights.tolist()))
    got = {r["doc_id"]: r for r in toxicity.score(docs, model).collect()}
    for r in docs.limit(60).collect():
        total = 0.0
        found = toxicity.words(pa.array([r["text"]]))
        best = [0.0] * len(found.start)
        for hashes, which in toxicity.features(found):
            for h, k in zip(hashes.tolist(), which.tolist()):
                w = weight.get(h, 0.0)
                best[k] = w if abs(w) > abs(best[k]) else best[k]
        total = sum(best)
        above = [1 / (1 + np.exp(-(total - t))) for t in model.thresholds]
        assert got[r["doc_id"]]["p_toxic"] == pytest.approx(above[0]) and got[r["doc_id"]]["expected_severity"] == pytest.approx(sum(above))


def test_packing_piece_by_piece(spark, sf):
    """Packing: the library's ids of every document, cut at the pieces, and no gap in any sequence."""
    from shardloom import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    ids = {i: [*e.ids, 1] for i, e in zip(texts, library.encode_batch(list(texts.values()), add_special_tokens=False))}
    rows = packing.op1_packing(spark, sf).collect()
    assert Counter((r["doc_id"], p) for r in rows for p in range(r["start"], r["start"] + r["length"])) == Counter((i, p) for i, x in ids.items() for p in range(len(x)))
    assert all(r["ids_crc32"] == zlib.crc32(np.array(ids[r["doc_id"]][r["start"] : r["start"] + r["length"]], "<u4").tobytes()) for r in rows)
    seats = Counter((r["sequence_id"], p) for r in rows for p in range(r["offset"], r["offset"] + r["length"]))
    assert max(seats.values()) == 1 and max(p for _, p in seats) < 2048


@pytest.mark.parametrize("n, most", [(40, 0), (120, 0), (400, 0)])
def test_buckets_find_pairs_at_the_threshold(n, most):
    """Of pairs whose similarity is 0.8 to 0.82 none shares fewer buckets than asked for."""
    rng = np.random.default_rng(n)
    missed = 0
    for _ in range(400):
        # a run of new k-mers in the middle: c / (2 n - c) is just above 0.8
        c = int(np.ceil(2 * n * 0.8 / 1.8))
        a = rng.integers(1, 2**63, n, dtype=np.uint64)
        at = int(rng.integers(0, c + 1))
        b = np.concatenate([a[:at], rng.integers(1, 2**63, n - c, dtype=np.uint64), a[at + n - c :]])
        assert 0.8 <= neardup.aligned(a, b) < 0.83
        keys = neardup.sketches(np.concatenate([a, b]), np.repeat([0, 1], n), 2)
        missed += int((keys[0] == keys[1]).sum() < neardup.SHARED)
    assert missed <= most


def test_paragraphs_named_like_furniture():
    page = '<body><article><p class="search results">One.</p><p class="ad">Buy.</p><div class="search box">Find.</div><p>Two.</p></article></body>'
    assert html.main_text(page) == "One. Two."
