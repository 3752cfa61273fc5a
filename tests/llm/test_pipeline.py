"""The pipeline's stages against what each operator's brute force says."""

import collections

import corpus_pipeline
from proxwatch.llm.common import settle


def test_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    columns = docs.columns
    sizes = []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = spark.createDataFrame(stage(spark, docs, sf_dir).toPandas(), docs.schema)
        assert docs.columns == columns, name
        sizes.append(docs.count())
    assert sizes[0] >= sizes[1] == sizes[0] and sizes[2] <= sizes[1] and sizes[3] == sizes[2]
    placed = corpus_pipeline.STAGES[-1][1](spark, docs, sf_dir).collect()
    assert {r["doc_id"] for r in placed} == {r["doc_id"] for r in docs.collect()}
    by = collections.Counter()
    for r in placed:
        by[r["sequence_id"]] += r["length"]
    assert max(by.values()) <= 2048


def test_run(spark, sf_dir):
    assert corpus_pipeline.run(spark, sf_dir).count() > 0


def test_packing_follows_the_mixture(spark, sf_dir):
    """Pieces of equal length stand in sequences in the order of the rows that the mixture lays out, read from its files."""
    docs = spark.createDataFrame([(i, "one two three" if i % 4 else "some more words than that one", ("a", "b")[i % 9 == 0]) for i in range(3000)], "doc_id long, text string, source string")
    together = "spark.sql.adaptive.coalescePartitions.enabled"
    spark.conf.set(together, "false")
    try:
        mixed = settle(corpus_pipeline.mix_sources(spark, docs, sf_dir))
    finally:
        spark.conf.unset(together)
    laid = []
    for f in sorted(mixed.inputFiles()):
        laid += [r["doc_id"] for r in spark.read.parquet(f).coalesce(1).collect()]
    assert len(mixed.inputFiles()) > 1 and sorted(laid) == list(range(3000)) != laid
    placed = {r["doc_id"]: r for r in corpus_pipeline.pack_sequences(spark, mixed, sf_dir).collect()}
    for length in {r["length"] for r in placed.values()}:
        at = [(placed[i]["sequence_id"], placed[i]["offset"]) for i in laid if placed[i]["length"] == length]
        assert len(at) > 100 and at == sorted(at)
