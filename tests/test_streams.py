"""Streams: what they write and where."""

from pyspark.sql import functions as F

from rulediv import registry
from rulediv.streaming import detect


def test_rows_of_a_stream_are_files_of_executors(spark, sf_dir):
    for name in ("q_stream_dedup", "q_stream_unary"):
        got = registry.queries()[name](spark, sf_dir)
        assert got.inputFiles(), name
    assert registry.queries()["q_stream_dedup"](spark, sf_dir).count() == spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id").distinct().count()


def test_late_rows_are_counted_without_a_table_on_the_driver(spark, tmp_path):
    at = lambda s: f"timestamp_ntz'2024-01-01 00:{s}'"
    spark.sql(" UNION ALL ".join(f"SELECT {i} AS event_id, {at(t)} AS ts" for i, t in enumerate(("00:00", "10:00", "10:00", "09:59", "20:00")))).union(spark.sql("SELECT 9, CAST(NULL AS timestamp_ntz)")).coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    tables = {t.name for t in spark.catalog.listTables()}
    assert registry.queries()["q_stream_late_data"](spark, str(tmp_path)).collect() == [(6, 2)]
    assert {t.name for t in spark.catalog.listTables()} == tables


def test_a_stream_without_rows(spark, sf_dir):
    none = detect.unary_violations(detect.events_stream(spark, f"{sf_dir}/events.parquet"), "false", "true").select("event_id", F.col("ts"))
    got = detect.drained(none)
    assert got.columns == ["event_id", "ts"] and got.count() == 0
