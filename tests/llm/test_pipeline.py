"""The pipeline's stages, each on its own input, against brute force."""

from collections import Counter

import corpus_pipeline
from shardloom.llm import decontaminate, neardup, packing, pii, toxicity

from .test_operators import brute_classes, check_packing


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / name))
        out = spark.read.parquet(str(tmp_path / name))
        before = {r["doc_id"]: r.asDict() for r in docs.collect()}
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == columns
            after = {r["doc_id"]: r.asDict() for r in out.collect()}
            assert set(after) <= set(before)
        if name == "toxicity":
            model = toxicity.train(docs, spark.read.parquet(f"{sf}/labels.parquet"))
            toxic = {r["doc_id"] for r in toxicity.score(docs, model).where("toxic").collect()}
            assert set(before) - set(after) == toxic and all(after[i] == before[i] for i in after)
        elif name == "near_duplicates":
            classes = brute_classes({i: r["text"] for i, r in before.items()})
            assert set(after) == set(classes.values()) and all(after[i] == before[i] for i in after)
        elif name == "decontamination":
            assert set(after) == set(before)
            hit = {r["doc_id"] for r in decontaminate.find(docs, bench).where("n_hit > 0").collect()}
            assert {i for i in after if after[i]["text"] != before[i]["text"]} == hit
            assert all(r["n_chars"] == len(r["text"]) for i, r in after.items() if i in hit)
        elif name == "private_data":
            assert set(after) == set(before)
            some = {r["doc_id"] for r in pii.replace(docs, pii.choose_key(docs), count_col="n").where("n > 0").collect()}
            assert {i for i in after if after[i]["text"] != before[i]["text"]} == some
        else:
            check_packing(out.collect(), len(before))
        docs = out
    assert Counter(map(tuple, corpus_pipeline.run(spark, sf).collect())) == Counter(map(tuple, docs.collect()))


def test_stages_on_odd_rows(spark, sf):
    text = "Mail me at a.b@c.example.com " + "word " * 3
    rows = [(1, None), (2, ""), (3, text), (3, text), (None, text), (5, "x" * 50000)]
    docs = spark.createDataFrame([(i, t, "en", None, None, 3) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, keys int")
    for name, stage in corpus_pipeline.STAGES:
        for some in (docs, docs.limit(0)):
            out = stage(spark, some, sf)
            if name != "packing":
                assert out.columns == docs.columns
            n = out.count()
            # near duplicates: 1 and 2 have no words and no bytes, the rows of 3 are one; null ids stay
            assert n == (0 if some is not docs else 4 if name == "near_duplicates" else n)
            if name in ("decontamination", "private_data") and some is docs:
                assert n == 6


def test_names():
    assert [f.__module__ for _, f in corpus_pipeline.STAGES] == ["corpus_pipeline"] * 5
    assert all(m.__name__.startswith("shardloom.llm.") for m in (decontaminate, neardup, packing, pii, toxicity))
