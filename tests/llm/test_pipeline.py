import corpus_pipeline
from treesample.llm import common


def test_stages_keep_their_contract(spark, sf):
    docs = common.table(spark, sf, "documents")
    columns, before = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = common.stored(stage(spark, docs, sf), "test-stage")
        assert out.columns == columns, name
        now = out.count()
        assert 0 < now <= before or name.startswith("mixing")
        if not name.startswith("mixing"):
            assert out.exceptAll(docs).count() == 0
        docs, before = out, now
    sequences = corpus_pipeline.STAGES[-1][1](spark, docs, sf).collect()
    assert sorted(r["slot"] for r in sequences) == list(range(len(sequences)))
    assert {r["doc_id"] for r in sequences} == {r["doc_id"] for r in docs.collect()}


def test_run_on_empty_documents(spark, sf, tmp_path):
    for name in ("documents", "labels", "benchmark"):
        t = common.table(spark, sf, name)
        (t.limit(0) if name == "documents" else t).write.parquet(str(tmp_path / f"{name}.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_run_on_odd_rows(spark, sf, tmp_path):
    """Nulls, empty texts, repeated rows, an extra column of a name used inside, and empty labels and benchmark."""
    from pyspark.sql import functions as F

    docs = common.table(spark, sf, "documents")
    odd = spark.createDataFrame([(None, "a b c", None, None, None), (7, None, "en", None, 0), (8, "", "en", "s", 0)], docs.schema)
    docs.limit(60).unionByName(docs.limit(5)).unionByName(odd).withColumn("_mix_copies", F.lit(1)).write.parquet(str(tmp_path / "documents.parquet"))
    for name in ("labels", "benchmark"):
        common.table(spark, sf, name).limit(0).write.parquet(str(tmp_path / f"{name}.parquet"))
    rows = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert rows and sorted(r["slot"] for r in rows) == list(range(len(rows)))


def test_base_columns_equal_sql(spark, sf):
    import duckdb

    from treesample.llm import queries

    con = duckdb.connect()
    for t in ("documents", "labels", "benchmark", "pages"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name, sql in queries.ORACLE.items():
        got, want = queries.QUERIES[name](spark, sf), con.sql(sql)
        cols = sorted(got.columns)
        assert cols == sorted(want.columns), name
        key = lambda rows: sorted(map(repr, rows))
        assert key(tuple(r[c] for c in cols) for r in got.collect()) == key(tuple(r[want.columns.index(c)] for c in cols) for r in want.fetchall()), name


def test_scratch_scope_removes_tables(spark, tmp_path):
    with common.scratch_scope(spark):
        path = common.scratch(spark, "scope")
        spark.range(3).write.parquet(path)
        assert spark.read.parquet(path).count() == 3
    assert path not in common._scratch
    import os

    assert not os.path.exists(path.removeprefix("file://"))
