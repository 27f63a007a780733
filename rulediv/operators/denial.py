"""Denial constraints of one relation: evidence masks of pairs and minimal approximate covers."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.plans.evaluate import WIDE

#: Attributes that evidence can have; it groups once by each of their sets.
MOST = 12


def evidence(frame: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """(mask, pairs) over ordered pairs of different tuples: bit i says that attribute i is equal, bit n + i that it differs; neither holds where a value is unknown.

    No pair of tuples or cells is made. For every set of attributes, groups by it say how many pairs are equal on it, by what is unknown in either tuple; pairs that are equal on exactly a set follow by inclusion and exclusion. So work grows with 2^attributes times the rows, however many values there are; at most MOST attributes. What reaches the driver has a row for each set and each pattern of unknowns."""
    n = len(attrs)
    if n > MOST:
        raise ValueError(f"evidence over more than {MOST} attributes")
    spark = frame.sparkSession
    nulls = sum((F.when(F.col(a).isNull(), F.lit(1 << i)).otherwise(F.lit(0)) for i, a in enumerate(attrs)), F.lit(0))
    cells = frame.select(*(F.col(a).alias(f"a{i}") for i, a in enumerate(attrs)), nulls.alias("nulls")).groupBy(*(f"a{i}" for i in range(n)), "nulls").agg(F.count(F.lit(1)).cast(WIDE).alias("n"))
    sets = spark.createDataFrame([(i,) for i in range(1 << n)], "set int")
    kept = [F.when(F.col("set").bitwiseAND(F.lit(1 << i)) != 0, F.col(f"a{i}")).alias(f"k{i}") for i in range(n)]
    shown = cells.crossJoin(F.broadcast(sets)).where(F.col("set").bitwiseAND(F.col("nulls")) == 0).select("set", *kept, "nulls", "n")
    groups = shown.groupBy("set", *(f"k{i}" for i in range(n)), "nulls").agg(F.sum("n").cast(WIDE).alias("n"))
    # A key has a row for each pattern of unknowns, so its list is short.
    listed = groups.groupBy("set", *(f"k{i}" for i in range(n))).agg(F.collect_list(F.struct("nulls", "n")).alias("x"))
    met = listed.select("set", F.explode("x").alias("a"), "x").select("set", "a", F.explode("x").alias("b"))
    counted = met.groupBy("set", F.col("a.nulls").bitwiseOR(F.col("b.nulls")).alias("unknown")).agg(F.sum(F.col("a.n") * F.col("b.n")).cast(WIDE).alias("pairs"))
    same = {r["nulls"]: int(r["n"]) for r in cells.groupBy("nulls").agg(F.sum("n").cast(WIDE).alias("n")).collect()}
    pairs = {(r["set"], r["unknown"]): int(r["pairs"]) for r in counted.collect()}
    out, every = [], (1 << n) - 1
    for unknown in {u for _, u in pairs}:
        known = every & ~unknown
        exact = {s: pairs.get((s, unknown), 0) - same.get(unknown, 0) for s in range(1 << n) if s & unknown == 0}
        for i in range(n):  # from "equal at least on s" to "equal exactly on s"
            for s in sorted(exact):
                if known >> i & 1 and not s >> i & 1:
                    exact[s] -= exact[s | 1 << i]
        out += [(s | (known & ~s) << n, p) for s, p in exact.items() if p]
    return spark.createDataFrame(sorted(out), "mask long, pairs long")


def mine_denial_constraints(frame: DataFrame, attrs: tuple[str, ...], error: float, max_len: int = 3) -> DataFrame:
    """(mask, violations) of minimal sets of predicates that at most a share `error` of pairs satisfy together. The evidence that reaches the driver has a row a mask, at most 3^attributes."""
    seen = {r["mask"]: r["pairs"] for r in evidence(frame, attrs).collect()}
    total, n, found = sum(seen.values()), 2 * len(attrs), []
    for size in range(1, max_len + 1):
        for bits in combinations(range(n), size):
            if len({b % len(attrs) for b in bits}) < size:
                continue  # an attribute cannot be equal and differ
            m = sum(1 << b for b in bits)
            if any(f & m == f for f, _ in found):
                continue
            bad = sum(p for mask, p in seen.items() if mask & m == m)
            if bad <= error * total:
                found.append((m, bad))
    return frame.sparkSession.createDataFrame([(m, int(b)) for m, b in found], "mask long, violations long")
