"""What the corpus operators have in common: the shared folder, written intermediate tables and Arrow text buffers."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own where that is unset and all runs on one machine (tests). On a cluster it must be set, as executors can't read a folder of the driver's machine."""
    folder = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = getattr(spark, "_rulediv_shared", None)
        if folder is None:
            folder = f"file://{tempfile.mkdtemp(prefix='rulediv-')}"
            spark._rulediv_shared = folder
    return folder.rstrip("/")


def written(df: DataFrame, name: str) -> DataFrame:
    """Write a table once to the shared folder and read it back.

    Lineage ends there, so the loss of an executor costs no recomputation, and the table's size is known to the planner."""
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All UTF-8 bytes of an Arrow text column, and n + 1 offsets into them. A null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.large_string())
    column = pc.fill_null(column.cast(pa.large_string()), "")
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def parts_by_bytes(batch: pa.RecordBatch, limit: int, column: str = "text"):
    """Parts of an Arrow batch that end where their texts reach `limit` bytes; a longer text is a part of its own. Spark bounds the batch itself (spark.sql.execution.arrow.maxBytesPerBatch, 64 MB)."""
    sizes = np.diff(text_buffers(batch.column(column))[1])
    start, total = 0, 0
    for i, n in enumerate(sizes.tolist()):
        if i > start and total + n > limit:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield batch.slice(start)


def crc32_of_id(column="doc_id"):
    """crc32 of the decimal text of an id; the folds of the learned operators are taken from it."""
    return F.crc32(F.col(column).cast("string"))


#: Longest text that a model learns from; with a number of rows it bounds what the driver holds.
TRAINING_TEXT_BYTES = 32 << 10


def sampled_texts(docs: DataFrame, chosen: DataFrame, rows: int, text_bytes: int = TRAINING_TEXT_BYTES) -> list:
    """The rows of documents to learn from: those of the chosen ids (at most `rows`, with a unique doc_id and columns of their own) with texts of up to `text_bytes`, null ones as empty. Ids that repeat bring no more than `rows` rows either."""
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).where(F.octet_length("text") <= text_bytes)
    found = texts.join(F.broadcast(chosen), "doc_id")
    # Ids alone tell whether some repeat; only then are texts ordered to be limited.
    if docs.select("doc_id").join(F.broadcast(chosen.select("doc_id")), "doc_id").count() > rows:
        found = found.orderBy(F.xxhash64("doc_id"), "doc_id", "text").limit(rows)
    return found.collect()


def give_back() -> None:
    """Return what a Python worker has freed to the machine: workers live on, and what one task needed at its peak would stay theirs."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


#: What this Python worker keeps between the tasks of one operator, by its name.
_kept: dict[str, object] = {}


def begin_lean() -> None:
    """At the start of a Python task or group: what the worker keeps for an operator goes, and so does what earlier tasks left free. Workers outlive stages, and a stage is not to share its memory with models of another."""
    _kept.clear()
    give_back()


def kept(name: str, make):
    """What a worker keeps between an operator's tasks, made in the first; nothing is kept for another operator meanwhile."""
    if name not in _kept:
        begin_lean()
        _kept[name] = make()
    return _kept[name]


def text_bytes(docs: DataFrame) -> tuple[int, int]:
    """Rows, and UTF-8 bytes of all texts."""
    rows, size = docs.agg(F.count(F.lit(1)), F.sum(F.octet_length("text"))).first()
    return rows, size or 0


def plain_names(docs: DataFrame, keep: tuple[str, ...]) -> tuple[DataFrame, dict[str, str]]:
    """The table with all but some columns renamed so that no name can clash, and the new name of each column."""
    names = {c: c if c in keep else f"_c{i}" for i, c in enumerate(docs.columns)}
    return docs.select(*(F.col(f"`{c}`").alias(n) for c, n in names.items())), names


def own_names(df: DataFrame, names: dict[str, str]) -> DataFrame:
    """The columns of `plain_names` under their own names again."""
    return df.select(*(F.col(n).alias(c) for c, n in names.items()))
