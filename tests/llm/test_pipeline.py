import corpus_pipeline

from topojoin.llm import queries

from ..conftest import bag


def test_stages_keep_columns_and_good_documents(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = [docs.count()]
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        if i < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns
        path = f"/tmp/checkpoints/topojoin/test-{i}-{id(out)}"
        out.write.mode("overwrite").parquet(path)
        docs = spark.read.parquet(path)
        rows.append(docs.count())
    assert rows[0] > rows[1] > rows[2] == rows[3] == rows[4] == rows[5]
    kept = {r.doc_id for r in docs.collect()}
    assert len([i for i, q in labels.items() if q == 0 and i in kept]) < 0.5 * sum(q == 0 for q in labels.values())


def test_queries_with_sql(spark, sf, duck):
    for name, sql in queries.ORACLE.items():
        got, want = queries.QUERIES[name](spark, sf), duck.sql(sql)
        assert bag(got.collect(), got.columns) == bag(want.fetchall(), want.columns)


def test_run(spark, sf):
    out = corpus_pipeline.run(spark, sf)
    assert out.count() > 0 and {"doc_id", "bucket", "batch"} <= set(out.columns)
    assert set(queries.QUERIES) >= {f"op{i}_" + q.split("_", 1)[1] for i in range(1, 11) for q in queries.QUERIES if q.startswith(f"op{i}_")}
    assert len({q.split("_")[0] for q in queries.QUERIES}) == 10
