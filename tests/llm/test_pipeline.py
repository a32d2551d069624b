"""The pipeline against a brute-force version of its stages."""

import re
from collections import Counter

from pyspark.sql import functions as F

import corpus_pipeline
from meetwalk.llm import language_id, mixing, simhash
from tests.llm.test_operators import brute_components, empty, odd, unchanged


def test_stages(spark, docs01):
    docs, names = docs01, [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language_id", "exact_dedup", "simhash_near_dedup", "mix_sources", "bpe_encode"]
    rows = [(r["doc_id"], r["text"]) for r in docs01.collect()]
    rows = [(i, t) for i, t in rows if any(c.isalpha() for c in t or "")]
    seen, unique = set(), []
    for i, t in sorted(rows):
        key = re.sub(r"[\x20\x09-\x0D]+", " ", t)
        if key not in seen:
            seen.add(key)
            unique.append((i, t))
    roots = brute_components([i for i, _ in unique], [simhash.fingerprint(t) for _, t in unique])
    want = [{i for i, _ in rows}, {i for i, _ in unique}, set(roots.values())]
    for (name, stage), ids in zip(corpus_pipeline.STAGES, [*want, None, None], strict=True):
        before = docs
        docs = spark.createDataFrame(stage(spark, docs, "").toPandas()) if name == "bpe_encode" else spark.createDataFrame(stage(spark, docs, "").collect(), docs.schema)
        if ids is not None:
            assert {r["doc_id"] for r in docs.select("doc_id").collect()} == ids and docs.columns == before.columns
        if name == "mix_sources":
            copies = {r["doc_id"]: r["copies"] for r in mixing.taken(before).collect() if r["copies"]}
            assert Counter(r["doc_id"] for r in docs.select("doc_id").collect()) == copies
    assert docs.filter("n_tokens = 0").count() == 0


def test_run(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert out.count() > 0 and "token_ids" in out.columns


def test_odd_tables(spark):
    for df in (odd(spark), empty(spark)):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, df, "")
            assert out.count() >= 0
            if name != "bpe_encode":
                unchanged(out, df)
    assert language_id.drop_unidentified(odd(spark), {"en": language_id.profile("the text")}).filter(F.col("text").isNull()).count() == 0
