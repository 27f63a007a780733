"""Tables of similar pairs for model predicates: blocking, then verification."""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.operators import minhashed

#: Rows of one side of a block of vector pairs.
BLOCK = 2048


def cosines(df: DataFrame, key: str, vector: str, least: float | None = None, within: str | None = None) -> DataFrame:
    """(a, b, c) of all pairs a < b of rows, of one value of `within` if given, with their cosine c; only those of at least `least`, if given.

    Every block of rows meets every block of its group once, each pair of blocks in one task by a matrix product: no pair is left out at any size, and memory is bounded by two blocks. A vector of zeros has the cosine NaN and reaches no `least`; rows with a null id, vector or group are in no pair."""
    rows = df.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"), (F.lit(0) if within is None else F.col(within)).alias("g")).where("id IS NOT NULL AND v IS NOT NULL AND g IS NOT NULL")
    sizes = rows.groupBy("g").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("blocks"))
    placed = rows.join(sizes, "g").withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    sides = placed.select("g", "id", "v", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")).select("g", "id", "v", "block", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"))

    def run(table: pa.Table) -> pa.Table:
        ids, block = table.column("id").to_numpy(), table.column("block").to_numpy()
        low, high = table.column("low")[0].as_py(), table.column("high")[0].as_py()
        own, other = np.flatnonzero(block == low), np.flatnonzero(block == high)
        flat = table.column("v").combine_chunks().flatten().to_numpy()
        m = flat.reshape(len(ids), -1)
        with np.errstate(divide="ignore", invalid="ignore"):
            m = m / np.linalg.norm(m, axis=1, keepdims=True)
        parts = []
        for at in range(0, len(own), 256):
            mine = own[at : at + 256]
            c = m[mine] @ m[other].T
            # Within a block each pair is met from both sides.
            keep = ids[mine][:, None] < ids[other] if low == high else ids[mine][:, None] != ids[other]
            i, j = np.nonzero(keep if least is None else keep & (c >= least))
            x, y = ids[mine[i]], ids[other[j]]
            parts.append(pa.table({"a": np.minimum(x, y), "b": np.maximum(x, y), "c": pa.array(c[i, j], from_pandas=False)}))
        return pa.concat_tables(parts) if parts else pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64()), "c": pa.array([], pa.float64())})

    return sides.groupBy("g", "low", "high").applyInArrow(run, "a long, b long, c double")


def cosine_pairs(df: DataFrame, key: str, vector: str, least: float) -> DataFrame:
    """(tid_t, tid_s) of different rows whose vectors have a cosine of at least `least`, each pair in both orders."""
    pairs = cosines(df, key, vector, least)
    turn = F.explode(F.array(F.struct(F.col("a").alias("tid_t"), F.col("b").alias("tid_s")), F.struct(F.col("b").alias("tid_t"), F.col("a").alias("tid_s"))))
    return pairs.select(turn.alias("p")).select("p.*")


def precomputed(pairs: DataFrame, path: str) -> DataFrame:
    """A model's table of pairs, written once and read from then on, so that no rule computes its predictions again."""
    pairs.write.mode("overwrite").parquet(path)
    return pairs.sparkSession.read.schema(pairs.schema).parquet(path)


def minhash_pairs(df: DataFrame, key: str, text, least: float, tables: int = 5, n: int = 3, features: int = 1 << 18) -> DataFrame:
    """(tid_t, tid_s, score) of pairs that MLlib's MinHash tables bring together, with their Jaccard similarity on hashed shingles of at least `least`. Approximate: `jaccard_pairs` is the exact way.

    The tables are those of MLlib's model; its similarity join, which carries both vectors in every pair that shares a value, is done by `minhashed` instead, with the same rows. Texts of fewer than n words and rows without an id are in no pair."""
    from pyspark.ml.feature import MinHashLSH
    from pyspark.ml.linalg import Vectors

    some = df.sparkSession.createDataFrame([(Vectors.sparse(features, [0], [1.0]),)], ["v"])
    model = MinHashLSH(inputCol="v", outputCol="h", numHashTables=tables, seed=1).fit(some)
    coefficients = [(int(x._1()), int(x._2())) for x in model._java_obj.randCoefficients()]
    docs = df.select(F.col(key).cast("long").alias("id"), F.lower(text).alias("text")).where("id IS NOT NULL AND text IS NOT NULL")
    met = minhashed.minhash_distances(docs, 1 - least + 1e-9, n, features, coefficients)
    return met.select("tid_t", "tid_s", F.round(1 - F.col("d"), 6).alias("score"))


def jaccard_pairs(df: DataFrame, key: str, text, least: float, n: int = 3) -> DataFrame:
    """(tid_t, tid_s, score) of pairs tid_t < tid_s whose shingle sets are at least `least` > 0 alike, the score rounded to six places.

    Sets are ordered by how many texts have a shingle, rare ones first. Two sets that are so much alike share a shingle among the first of each, as many as a set can lack and one more; only pairs that do, and whose sizes and places allow the score, are compared in full. Hashes find the pairs, the shingles themselves score them."""
    low = least - 5e-7  # what is rounded to `least`
    docs = df.select(F.col(key).cast("long").alias("id"), F.lower(text).alias("text")).where("id IS NOT NULL AND text IS NOT NULL")

    blank = re.compile("[ \\t\\n\\x0b\\f\\r]+")

    def shingle_set(text):
        words = [w for w in blank.split(text or "") if w]
        return {" ".join(words[i : i + n]) for i in range(len(words) - n + 1)}

    def hashes(batches):
        for batch in batches:
            ids, sets = batch.column("id").to_pylist(), [shingle_set(t.as_py()) for t in batch.column("text")]
            for i in range(0, len(ids), 500):
                flat = b"".join(hashlib.blake2b(x.encode(), digest_size=8).digest() for found in sets[i : i + 500] for x in found)
                sizes = [len(found) for found in sets[i : i + 500]]
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.array(ids[i : i + 500], np.int64), sizes)), pa.array(np.repeat(np.array(sizes, np.int32), sizes)), pa.array(np.frombuffer(flat, np.int64))], ["id", "n", "h"])

    hashed = docs.mapInArrow(hashes, "id long, n int, h long")
    shared = hashed.groupBy("h").agg(F.count(F.lit(1)).alias("texts")).where("texts > 1")
    # A shingle of one text alone comes first and meets nothing: it takes a place only.
    ranked = hashed.join(shared, "h").groupBy("id", "n").agg(F.array_sort(F.collect_list(F.struct("texts", "h"))).alias("hs"))
    placed = ranked.withColumn("alone", F.col("n") - F.size("hs")).withColumn("room", F.floor(F.col("n") * (1 - low) + 1e-9).cast("int") + 1 - F.col("alone")).where("room > 0")
    first = placed.select("id", "n", "alone", F.posexplode(F.slice("hs", F.lit(1), F.col("room"))).alias("at", "x")).select("id", "n", (F.col("n") - F.col("alone") - F.col("at")).alias("left"), F.col("x.h").alias("h"))
    a, b = (first.select("h", *(F.col(c).alias(f"{c}_{s}") for c in ("id", "n", "left"))) for s in "ts")
    allowed = F.least("left_t", "left_s") + 1e-9 >= low / (1 + low) * (F.col("n_t") + F.col("n_s"))
    pairs = a.join(b, "h").where((F.col("id_t") < F.col("id_s")) & allowed).select("id_t", "id_s").distinct()
    full = pairs.join(docs.select(F.col("id").alias("id_t"), F.col("text").alias("text_t")), "id_t").join(docs.select(F.col("id").alias("id_s"), F.col("text").alias("text_s")), "id_s")

    def score(batches):
        last, known = None, set()
        for batch in batches:
            out = []
            for y, s, t in zip(batch.column("id_s").to_pylist(), batch.column("text_t"), batch.column("text_s")):
                if y != last:
                    last, known = y, shingle_set(t.as_py())
                own = shingle_set(s.as_py())
                both = len(own & known)
                out.append(both / (len(own) + len(known) - both))
            yield pa.RecordBatch.from_arrays([batch.column("id_t"), batch.column("id_s"), pa.array(out, pa.float64())], ["tid_t", "tid_s", "score"])

    scored = full.select("id_t", "id_s", "text_t", "text_s").mapInArrow(score, "tid_t long, tid_s long, score double")
    return scored.select("tid_t", "tid_s", F.round("score", 6).alias("score")).where(F.col("score") >= least)
