"""The repaired relation holds all documents, however long."""

import duckdb

from nearorder import workloads


def test_all_documents_are_repaired(spark, sf):
    n = spark.read.parquet(f"{sf}/documents.parquet").count()
    assert [tuple(r) for r in workloads.QUERIES["repaired_keys"](spark, sf).collect()] == [(n, True, 0)]
    with duckdb.connect() as c:
        c.sql(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
        assert c.sql(workloads.ORACLES["repaired_keys"]).fetchall() == [(n, True, 0)]
