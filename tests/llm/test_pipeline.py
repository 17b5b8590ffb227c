"""The pipeline's stages, one by one and whole."""

import corpus_pipeline
import edge

from textrel.llm import registry


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema]
        assert out.count() >= 0.8 * docs.count()
        docs = out
    assert corpus_pipeline.STAGES[-1][1](spark, docs, sf).where("length <= 0").isEmpty()


def test_run(spark, sf):
    got = corpus_pipeline.run(spark, sf)
    assert got.groupBy("sequence_id").sum("length").where("`sum(length)` > 2048").isEmpty()


def test_edges(spark, sf):
    rows = [(r[0], r[1], "en", "s", len(r[1] or "")) for r in edge.rows()]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    for some in (rows, []):
        docs = spark.createDataFrame(some, schema)
        for _, stage in corpus_pipeline.STAGES[:-1]:
            docs = stage(spark, docs, sf)
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        assert (corpus_pipeline.STAGES[-1][1](spark, docs, sf).count() > 0) == bool(some)


def test_every_operator_has_its_query():
    assert {int(q[2:].split("_")[0]) for q in registry.QUERIES} == set(range(1, 11))
