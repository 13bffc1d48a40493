"""The pipeline: stage contracts on a small size, and the result against the stages' brute force."""

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from mergewise.llm import common, decontaminate, language_id

SF = "/root/testdata/sf0.001"


def test_stages_one_by_one(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["language_id", "ngram_jaccard_join", "benchmark_decontamination", "secret_scans", "source_mixing"]
    before = {r["doc_id"]: r for r in docs.collect()}
    current, seen = docs, []
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, current, SF)
        if name != names[-1]:
            assert out.dtypes == docs.dtypes
        current = out.checkpoint()
        seen.append({r["doc_id"] for r in current.collect()})
    assert all(a >= b for a, b in zip([set(before), *seen], seen))
    assert len(seen[0]) >= 0.99 * len(before) and seen[2] == seen[3] == seen[4]
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    leaked = {r["doc_id"] for r in decontaminate.find_leaks(docs, bench, "doc_id", "text").collect()}
    assert not leaked & seen[2] and seen[1] - leaked == seen[2]
    out = current.collect()
    by = {}
    for r in out:
        by.setdefault(r["source"], []).append(r)
    assert all(abs(sum(x["taken"] for x in v) - v[0]["target"]) <= 1 for v in by.values())


def test_run_agrees_with_itself(spark):
    a = sorted(map(tuple, corpus_pipeline.run(spark, SF).collect()))
    assert a == sorted(map(tuple, corpus_pipeline.run(spark, SF).collect())) and a


def odd_documents(spark):
    """The small table with rows that each stage must decide on or survive, and columns whose names the stages use themselves."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    first = docs.where("text is not null and length(text) > 400").orderBy("doc_id").first()
    other = docs.where("text is not null and length(text) > 400").orderBy(F.desc("doc_id")).first()
    rows = [
        (9_000_001, None, "en", "s1", 0), (9_000_002, "", "en", "s1", 0), (9_000_003, "4711 ... 12", None, None, 11), (9_000_004, "zxq vrk tplm wzz qqq ktrw mnbv " * 30, "en", "s1", 900),
        (9_000_005, first["text"], "en", "s2", 1), (9_000_005, first["text"], "en", "s2", 1), (9_000_006, (first["text"] + " ") * 200, "en", None, 2), (9_000_007, other["text"] + " ghp_Zz9Yy8Xx7Ww6Vv5Uu4Tt3", "en", "s3", 3),
        (None, other["text"] + " and some more words of its own", "en", "s1", 4),
    ]
    return docs.unionByName(spark.createDataFrame(rows, docs.schema)), first["doc_id"]


def test_odd_rows_have_defined_results(spark):
    docs, copied = odd_documents(spark)
    clash = docs.withColumns({"_id": F.lit("i"), "_text": F.lit("t"), "_kept": F.lit(1), "n": F.lit(2), "_cut": F.lit(3), "_own": F.lit(4)})
    stages = dict(corpus_pipeline.STAGES)
    named = stages["language_id"](spark, clash, SF)
    kept = {r["doc_id"] for r in named.collect()}
    assert named.columns == clash.columns and not kept & {9_000_001, 9_000_002, 9_000_003} and {9_000_005, 9_000_006, 9_000_007, None} <= kept
    for name in ("ngram_jaccard_join", "benchmark_decontamination", "secret_scans"):
        out = stages[name](spark, clash, SF)
        assert out.columns == clash.columns and out.count() <= clash.count()
    once = stages["ngram_jaccard_join"](spark, docs, SF).collect()
    ids = [r["doc_id"] for r in once]
    assert len(ids) == len(set(ids)) and copied in ids and 9_000_005 not in ids and {9_000_001, 9_000_002} <= set(ids)
    masked = {r["doc_id"]: r["text"] for r in stages["secret_scans"](spark, docs, SF).collect()}
    assert masked[9_000_007].endswith(" <SECRET>") and masked[9_000_001] is None and masked[9_000_002] == ""
    mixed = {r["doc_id"]: r for r in stages["source_mixing"](spark, docs, SF).collect()}
    assert mixed[9_000_001]["taken"] == mixed[9_000_002]["taken"] == 0
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0


def test_driver_gives_memory_back(spark, monkeypatch):
    assert "rim native heap" in common.trim_jvm(spark)
    calls = []
    monkeypatch.setattr(common, "release", lambda s: calls.append(s))
    common.stage(spark.range(3), "little")
    monkeypatch.setattr(common, "HEAP_HELD", 0.0)
    assert common.stage(spark.range(3), "much").count() == 3 and len(calls) <= 2 and calls
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    released = []
    monkeypatch.setattr(corpus_pipeline, "release", lambda s: released.append(s))
    assert corpus_pipeline.mix(spark, docs, SF).count() == docs.count() and len(released) == 2


def test_sample_of_languages_is_sent_in_two_bytes_a_slot(spark, monkeypatch):
    """Slots fit, and the model is the one that four bytes a slot give."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert language_id.DIMS - 1 <= np.iinfo(language_id._SLOT).max and np.dtype(language_id._SLOT).itemsize == 2
    small = language_id.train(docs, "doc_id", "text", "lang")
    monkeypatch.setattr(language_id, "_SLOT", np.int32)
    wide = language_id.train(docs, "doc_id", "text", "lang")
    assert (small["w"] == wide["w"]).all() and (small["typical"]["seen"] == wide["typical"]["seen"]).all() and small["temperature"] == wide["temperature"]
