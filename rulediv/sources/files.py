"""Relations from and to files of the usual formats, catalog tables and streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv", "text")


def read_relation(spark: SparkSession, source: str, form: str = "parquet", schema: str | None = None, columns: list[str] | None = None, where: str | None = None, **options) -> DataFrame:
    """A relation from files of a format, or from a catalog table (form "table"). Columns and the filter reach the scan. Formats without a schema of their own should be given one: inferring it reads the files twice."""
    if form == "table":
        frame = spark.table(source)
    elif form in FORMATS:
        reader = spark.read.format(form).options(**({"header": "true"} | options if form == "csv" else options))
        frame = (reader.schema(schema) if schema else reader).load(source)
    else:
        raise ValueError(f"{form} is none of {', '.join(FORMATS)}, table")
    frame = frame.where(where) if where else frame
    return frame.select(*columns) if columns else frame


def write_relation(frame: DataFrame, target: str, form: str = "parquet", by: list[str] | None = None, buckets: int = 0, mode: str = "errorifexists") -> None:
    """The relation as files of a format, or as a catalog table, partitioned by columns or, for a table, bucketed by them so that joins on them need no exchange."""
    if form == "csv":
        frame.write.mode(mode).option("header", "true").partitionBy(*(by or [])).csv(target)
    elif form == "table":
        writer = frame.write.mode(mode).format("parquet")
        (writer.bucketBy(buckets, *by).sortBy(*by) if buckets and by else writer.partitionBy(*by) if by else writer).saveAsTable(target)
    elif form in FORMATS:
        frame.write.mode(mode).format(form).partitionBy(*(by or [])).save(target)
    else:
        raise ValueError(f"{form} is none of {', '.join(FORMATS)}, table")


def stream_relation(spark: SparkSession, folder: str, schema: str, form: str = "parquet", files_per_trigger: int = 100) -> DataFrame:
    """A stream of the files that arrive in a folder."""
    return spark.readStream.schema(schema).format(form).option("maxFilesPerTrigger", files_per_trigger).load(folder)


def stream_to(stream: DataFrame, target: str, checkpoint: str, form: str = "parquet", mode: str = "append"):
    """A query that writes all that is there to files and ends; run again it goes on where it stopped."""
    return stream.writeStream.format(form).outputMode(mode).option("path", target).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
