import pytest

from strataset.plans import extras, queries, surrounding, variants  # noqa: F401 - they register more
from tests.oracle import agree

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query_agrees_with_sql(spark, name):
    agree(spark, name, queries.QUERIES[name], queries.ORACLES[name], SF)


def test_entry(spark):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert e.entry(spark).count() > 0


def test_whole_table_joins_leave_no_row_out(spark):
    read = lambda t: spark.read.parquet(f"{SF}/{t}.parquet")
    assert queries.QUERIES["join_null_safe_whole"](spark, SF).count() == read("labels").count()
    assert queries.QUERIES["join_weight_bins_whole"](spark, SF).count() == read("events").where("value IS NOT NULL").count()


def test_late_rows_are_the_whole_earlier_half(spark, monkeypatch):
    fed = []
    monkeypatch.setattr(extras.maintain, "late_dropped", lambda s, stream, *a: fed.append(stream))
    extras.late(spark, SF)
    events = spark.read.parquet(f"{SF}/events.parquet")
    query = fed[0].writeStream.format("memory").queryName("fed").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("fed").count() == events.count()
