"""Construction of the predicate space: constants, thresholds, correlated attributes, and selection by graphical lasso."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.plans.evaluate import Relations


def categorical_constants(frame: DataFrame, attrs: list[str], max_values: int, min_rows: int) -> DataFrame:
    """(attr, value, n) of values with at least `min_rows` rows, for attributes with at most about `max_values` values (a sketch decides)."""
    known = frame.agg(*(F.approx_count_distinct(a).alias(a) for a in attrs)).first()
    kept = [a for a in attrs if known[a] <= max_values]
    shown = frame.select(F.explode(F.array(*(F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in kept))).alias("p")).select("p.*")
    return shown.where("value IS NOT NULL").groupBy("attr", "value").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_rows)


def tree_thresholds(frame: DataFrame, attr: str, target: str, max_depth: int) -> DataFrame:
    """(attr, threshold) of the splits of a decision tree of the attribute against a categorical target."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    rows = frame.select(F.col(attr).cast("double").alias(attr), target).dropna()
    indexed = StringIndexer(inputCol=target, outputCol="label").fit(rows).transform(rows)
    model = DecisionTreeClassifier(maxDepth=max_depth, maxBins=64).fit(VectorAssembler(inputCols=[attr], outputCol="features").transform(indexed))
    import re

    found = sorted({float(x) for x in re.findall(r"<= (-?[\d.]+)", model.toDebugString)})
    return frame.sparkSession.createDataFrame([(attr, x) for x in found], "attr string, threshold double")


def value_overlap(rels: Relations, columns: dict[str, list[str]], least: float) -> DataFrame:
    """(a, b, overlap) of attributes whose sets of values have a Jaccard overlap of at least `least`; from one pass over distinct values."""
    values = None
    for name, attrs in columns.items():
        part = rels[name].select(F.explode(F.array(*(F.struct(F.lit(f"{name}.{a}").alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs))).alias("p")).select("p.*").where("value IS NOT NULL").distinct()
        values = part if values is None else values.unionByName(part)
    sizes = values.groupBy("attr").agg(F.count(F.lit(1)).alias("n"))
    # Attributes are few: a value meets at most all of them.
    shared = values.groupBy("value").agg(F.sort_array(F.collect_set("attr")).alias("attrs")).groupBy("attrs").agg(F.count(F.lit(1)).alias("c"))
    pairs = shared.select(F.explode("attrs").alias("a"), "attrs", "c").select("a", F.explode("attrs").alias("b"), "c").where("a < b").groupBy("a", "b").agg(F.sum("c").alias("c"))
    counted = pairs.join(sizes.withColumnRenamed("attr", "a").withColumnRenamed("n", "x"), "a").join(sizes.withColumnRenamed("attr", "b").withColumnRenamed("n", "y"), "b")
    overlap = F.col("c") / (F.col("x") + F.col("y") - F.col("c"))
    return counted.where(overlap >= least).select("a", "b", F.round(overlap, 6).alias("overlap"))


def graphical_lasso(cov: np.ndarray, alpha: float, rounds: int = 100) -> np.ndarray:
    """Sparse inverse covariance: block coordinate descent, each column a lasso."""
    n = len(cov)
    w = cov + alpha * np.eye(n)
    betas = np.zeros((n, n))
    for _ in range(rounds):
        before = w.copy()
        for j in range(n):
            rest = np.arange(n) != j
            v, s = w[np.ix_(rest, rest)], cov[rest, j]
            b = betas[rest, j]
            for _ in range(50):
                last = b.copy()
                for i in range(n - 1):
                    r = s[i] - v[i] @ b + v[i, i] * b[i]
                    b[i] = np.sign(r) * max(abs(r) - alpha, 0) / v[i, i]
                if np.abs(b - last).max() < 1e-7:
                    break
            betas[rest, j] = b
            w[rest, j] = w[j, rest] = v @ b
        if np.abs(w - before).max() < 1e-6:
            break
    theta = np.zeros((n, n))
    for j in range(n):
        rest = np.arange(n) != j
        theta[j, j] = 1 / max(1e-12, w[j, j] - w[rest, j] @ betas[rest, j])
        theta[rest, j] = -betas[rest, j] * theta[j, j]
    return theta


def select_predicates(frame: DataFrame, attrs: list[str], heads: list[str], alpha: float, pairs: int = 20_000, seed: int = 0) -> DataFrame:
    """(attr, partial) of equality predicates with a non-zero partial correlation to some head, over pairs of tuples: each tuple meets the one that a seeded order puts before it within a bucket of the order. Sums of products are aggregated by Spark; the matrix on the driver has a row a predicate."""
    from pyspark.sql.window import Window

    near = Window.partitionBy("bucket").orderBy("turn", "tid")
    # A uniform sample, whatever the files' order; the windows are over its `pairs` rows.
    drawn = frame.select("tid", *attrs, F.xxhash64("tid", F.lit(seed)).alias("turn")).orderBy("turn", "tid").limit(pairs)
    rows = drawn.withColumn("bucket", F.pmod(F.xxhash64("turn"), F.lit(64)))
    both = rows.select(*(F.coalesce(F.col(a) == F.lag(a).over(near), F.lit(False)).cast("double").alias(a) for a in attrs))
    sums = both.agg(F.count(F.lit(1)).alias("n"), *(F.sum(F.col(a)).alias(f"s{i}") for i, a in enumerate(attrs)), *(F.sum(F.col(a) * F.col(b)).alias(f"p{i}_{j}") for i, a in enumerate(attrs) for j, b in enumerate(attrs) if i <= j)).first()
    mean = np.array([sums[f"s{i}"] for i in range(len(attrs))]) / sums["n"]
    cov = np.array([[sums[f"p{min(i, j)}_{max(i, j)}"] / sums["n"] for j in range(len(attrs))] for i in range(len(attrs))]) - np.outer(mean, mean)
    spread = np.sqrt(np.maximum(np.diag(cov), 1e-12))
    theta = graphical_lasso(cov / np.outer(spread, spread), alpha)
    scale = np.sqrt(np.diag(theta))
    partial = -theta / np.outer(scale, scale)
    rows = [(a, float(max((partial[i, attrs.index(h)] for h in heads if h != a), key=abs, default=0.0))) for i, a in enumerate(attrs) if a not in heads]
    return frame.sparkSession.createDataFrame([(a, round(p, 6)) for a, p in rows if abs(p) > 1e-8], "attr string, partial double")
