"""The pipeline: stages chain, keep the columns, and undo what they should."""

import corpus_pipeline
from varietywin.llm import entries, packing
from varietywin.llm.scratch import cut


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    extra = [(10**6 + k, docs.first().text, "en", "srcX", 5) for k in range(30)]
    docs = docs.unionByName(spark.createDataFrame(extra, docs.schema))
    names = docs.columns
    counts = [docs.count()]
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = cut(stage(spark, docs, sf), "stage")
        assert docs.columns == names
        counts.append(docs.count())
    assert counts == sorted(counts, reverse=True) and counts[-1] > 0.5 * counts[0]
    assert docs.where("doc_id >= 1000000").count() == 0
    assert docs.where("n_chars <> length(text)").count() < docs.count()
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert packed.select("doc_id").distinct().count() == docs.count()


def test_whole_run_and_empty_input(spark, sf, tmp_path):
    assert corpus_pipeline.run(spark, sf).count() > 0
    spark.read.parquet(f"{sf}/documents.parquet").limit(0).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_entries_match_their_contract(spark, sf):
    want = {f"op{k}" for k in range(1, 11)}
    assert {n.split("_")[0] for n in entries.queries()} == want
    assert packing.PACKED_SCHEMA.count(",") == 6
