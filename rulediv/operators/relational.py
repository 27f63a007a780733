"""Joins and helpers that rule work needs and Spark has no single operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def band_join(left: DataFrame, right: DataFrame, a: str, b: str, width: float) -> DataFrame:
    """Rows with |a - b| <= width: right rows are put in the three buckets of that width around theirs, so the join is one of equal buckets."""
    l = left.withColumn("_bucket", F.floor(F.col(a) / width))
    r = right.withColumn("_bucket", F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda i: F.floor(F.col(b) / width) + i)))
    return l.join(r, "_bucket").where(F.abs(F.col(a) - F.col(b)) <= width).drop("_bucket")


def interval_join(points: DataFrame, spans: DataFrame, at: str, start: str, end: str, seconds: int) -> DataFrame:
    """Points within [start, end): spans are put in every bucket of so many seconds that they touch."""
    p = points.withColumn("_bucket", F.floor(F.unix_timestamp(at) / seconds))
    s = spans.withColumn("_bucket", F.explode(F.sequence(F.floor(F.unix_timestamp(start) / seconds), F.floor(F.unix_timestamp(end) / seconds))))
    return p.join(s, "_bucket").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_bucket")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], on: str, value: str, tie: str, name: str) -> DataFrame:
    """left with the last right value at or before its time within `by`, through one union and one window; null where there is none. Of right rows at one time the greatest `tie` counts."""
    l = left.withColumn("_side", F.lit(1)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_tie", F.lit(None).cast(right.schema[tie].dataType))
    r = right.select(*by, on, F.lit(0).alias("_side"), F.col(value).alias("_v"), F.col(tie).alias("_tie"))
    both = l.unionByName(r, allowMissingColumns=True)
    order = Window.partitionBy(*by).orderBy(on, "_side", "_tie").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(name, F.last("_v", ignorenulls=True).over(order)).where("_side = 1").drop("_side", "_v", "_tie")


def salted_join(left: DataFrame, right: DataFrame, on: str, salts: int = 8) -> DataFrame:
    """An equi-join in which a hot key of the left side is spread over so many tasks; the right side is copied as often."""
    l = left.withColumn("_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    r = right.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return l.join(r, [on, "_salt"]).drop("_salt")


def cosine(a: str, b: str):
    """Cosine of two array columns."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, z: s + z)
    return dot(F.col(a), F.col(b)) / F.sqrt(dot(F.col(a), F.col(a)) * dot(F.col(b), F.col(b)))
