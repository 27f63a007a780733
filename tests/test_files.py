"""Relations through files, tables and streams, back and forth."""

import pytest

from rulediv.sources.files import read_relation, stream_relation, stream_to, write_relation

SCHEMA = "tid long, name string, v double"


@pytest.fixture(scope="module")
def frame(spark):
    return spark.createDataFrame([(1, "a b", 0.5), (2, "c,d", None), (3, None, 2.0)], SCHEMA)


@pytest.mark.parametrize("form", ["parquet", "orc", "json", "csv"])
def test_files(spark, frame, tmp_path, form):
    write_relation(frame, f"{tmp_path}/x", form)
    back = read_relation(spark, f"{tmp_path}/x", form, SCHEMA)
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, frame.collect()))
    assert [tuple(r) for r in read_relation(spark, f"{tmp_path}/x", form, SCHEMA, ["name"], "tid = 2").collect()] == [("c,d",)]


def test_tables(spark, frame):
    spark.sql("DROP TABLE IF EXISTS rules_of_files")
    write_relation(frame, "rules_of_files", "table", ["tid"], 4)
    assert read_relation(spark, "rules_of_files", "table").count() == 3
    spark.sql("DROP TABLE rules_of_files")
    with pytest.raises(ValueError):
        read_relation(spark, "x", "xml")


def test_streams(spark, frame, tmp_path):
    write_relation(frame, f"{tmp_path}/in")
    for _ in range(2):  # the second run finds nothing new
        stream_to(stream_relation(spark, f"{tmp_path}/in", SCHEMA).where("v > 1"), f"{tmp_path}/out", f"{tmp_path}/check").awaitTermination()
    assert [tuple(r) for r in read_relation(spark, f"{tmp_path}/out").collect()] == [(3, None, 2.0)]
