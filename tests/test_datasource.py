import duckdb

from treegrow.operators import relational


def test_data_source_carries_a_given_table(spark, sf):
    query, sql = relational.REGISTRY["op_datasource"]
    got = {r["cls"]: r["n"] for r in query(spark, sf).collect()}
    rows = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    assert sum(got.values()) == rows
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{sf}/lineitem.parquet'")
    assert got == dict(con.execute(sql).fetchall())


def test_data_source_without_rows(spark, tmp_path):
    spark.dataSource.register(relational.TrainingRows)
    spark.createDataFrame([], "age double, salary double").write.format("treegen").option("path", str(tmp_path / "rows")).mode("append").save()
    assert spark.read.format("treegen").option("path", str(tmp_path / "rows")).load().collect() == []
