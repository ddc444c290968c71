import corpus_pipeline
from vertexspark.core.lineage import materialise
from vertexspark.llm import ngram_join, registry


def test_stages_keep_the_columns_and_take_effect(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet").selectExpr("*", "'x' AS score", "1 AS rid")
    sizes = []
    for name, stage in corpus_pipeline.STAGES:
        out = materialise(stage(spark, docs, sf), name)
        if name != "packing":
            assert out.columns == docs.columns
        if name == "ngram_join":
            assert ngram_join.groups(out).where("not kept").count() == 0
        sizes.append(out.count())
        docs = out
    # the 87 labels here may be too few for the classifier: test_texts covers it
    assert sizes[0] <= 200 and sizes[1] < sizes[0] and sizes[2] == sizes[1] and sizes[4] > 0


def test_registered_names():
    assert sorted(int(n[2:].split("_")[0]) for n in registry.QUERIES) == list(range(1, 11))
    assert set(registry.oracle_sql()) <= set(registry.queries())
