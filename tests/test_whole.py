"""Queries that take all of their tables."""


def test_stream_publishes_for_all_suppliers(spark):
    from __spark_entry__ import queries

    d = "/root/testdata/sf0.01"
    out = queries()["q_stream_publish"](spark, d)
    assert out.select("site_id").distinct().count() == spark.read.parquet(f"{d}/supplier.parquet").count() > 10
