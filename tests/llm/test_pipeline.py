"""Every stage against what its operator decides on the stage's own input, and run() as a whole."""

import corpus_pipeline
from siteshard.llm import common, decontaminate, exact_dedup, near_dedup, quality

SF = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, []
    for at, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, SF)
        out.write.parquet(str(tmp_path / str(at)))
        after = spark.read.parquet(str(tmp_path / str(at)))
        ids, left = {r["doc_id"] for r in docs.collect()}, {r["doc_id"] for r in after.collect()}
        if at < 4:
            assert after.columns == columns and after.count() == len(left)
        if name == "quality classifier":
            wanted = {r["doc_id"] for r in quality.classify(docs, spark.read.parquet(f"{SF}/labels.parquet")).where("predicted = 1").collect()}
        elif name == "exact dedup":
            wanted = {r["doc_id"] for r in exact_dedup.exact_groups(docs).where("kept").collect()}
        elif name == "MinHash near-dedup":
            wanted = {r["doc_id"] for r in near_dedup.near_classes(docs).where("kept").collect()}
        elif name == "benchmark decontamination":
            wanted = {r["doc_id"] for r in decontaminate.contaminated(docs, spark.read.parquet(f"{SF}/benchmark.parquet")).where("not contaminated").collect()}
        else:
            wanted = ids
        assert left == wanted
        docs = after
        seen.append(name)
    whole = corpus_pipeline.run(spark, SF)
    assert len(seen) == 5 and sorted(map(str, whole.drop("sequence_id", "offset").collect())) == sorted(map(str, docs.drop("sequence_id", "offset").collect()))


def test_each_stage_gives_back_the_executors_garbage(spark, monkeypatch):
    """In local mode the driver's JVM is the executor's."""
    beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    whole = lambda: sum(b.getCollectionCount() for b in beans if "Young" not in b.getName())
    before = whole()
    common.settle_executors(spark)
    assert whole() > before  # tasks that ask at once may share one
    asked = []
    monkeypatch.setattr(corpus_pipeline, "settle_executors", asked.append)
    for name in ("good_documents", "exact_dedup", "near_dedup", "decontaminate", "pack_documents"):
        monkeypatch.setattr(corpus_pipeline, name, lambda docs, *_: docs)
    for _, stage in corpus_pipeline.STAGES:
        stage(spark, spark.read.parquet(f"{SF}/documents.parquet"), SF)
    assert asked == [spark] * 5
