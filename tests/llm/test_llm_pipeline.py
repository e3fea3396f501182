import corpus_pipeline
import numpy as np
from pyspark.sql import functions as F

from chainframe.llm import decontaminate, mixing, secret_scan, simhash


def test_pipeline_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "simhash_near_dedup", "decontamination", "secret_scan", "mixing"]
    before = docs
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        after = stage(spark, before, sf).persist()
        if k < 4:
            assert after.columns == docs.columns and dict(after.dtypes) == dict(docs.dtypes)
        ids = [r["doc_id"] for r in after.select("doc_id").collect()]
        assert len(ids) == len(set(ids)) and set(ids) <= {r["doc_id"] for r in before.select("doc_id").collect()}
        if name == "simhash_near_dedup":
            sets = {i: frozenset(simhash.shingle_hashes(texts[i].encode(), 5).tolist()) for i in ids}
            assert len(set(sets.values())) == len(ids)
            for i in ids:  # no two that stay are relatives
                assert not any(j < i and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) for j in ids)
            everything = {r["doc_id"] for r in before.collect()}
            for lost in everything - set(ids):  # each has a relative that stayed or went with it
                own = set(simhash.shingle_hashes(texts[lost].encode(), 5).tolist())
                assert any(j != lost and len(own & (s := set(simhash.shingle_hashes(texts[j].encode(), 5).tolist()))) >= 0.8 * len(own | s) for j in everything)
        if name == "decontamination":
            items = [decontaminate.normal_words(r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
            for r in after.collect():
                joined = b" " + b" ".join(decontaminate.normal_words(r["text"])) + b" "
                assert not any(b" " + b" ".join(i) + b" " in joined for i in items)
        if name == "secret_scan":
            assert after.where(F.col("text").rlike("[0-9a-f]{40}")).count() == 0
            hit = before.where(F.col("text").rlike('token = "[0-9a-f]{40}"')).select("doc_id")
            assert after.join(hit, "doc_id").where(F.col("text").contains(secret_scan.MASK)).count() == hit.count()
            assert after.where("n_chars <> length(text)").count() == 0
        if name == "mixing":
            t = after.groupBy("source").agg(F.first("target").alias("t"), F.sum("taken").alias("s")).collect()
            assert all(np.isclose(r["t"], r["s"], atol=1.0) for r in t)
        before = after
    assert corpus_pipeline.run(spark, sf).count() == before.count()
    assert mixing.n_ranges(0) == 1
