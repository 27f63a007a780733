"""Relations and rule spaces that several workloads use."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulediv.functions.diversity import Combined, MaxMinDistance, NonOverlap, TupleCoverage
from rulediv.operators.coverage import coverage_counter
from rulediv.operators.space import RuleSpace, equality
from rulediv.plans.evaluate import Relations
from rulediv.plans.rules import Rule, fd
from rulediv.sources.planted import RELATIONS, relation

TIDS = {"nation": "n_nationkey", "region": "r_regionkey", "orders": "o_orderkey", "customer": "c_custkey", "part": "p_partkey", "documents": "doc_id", "embeddings": "vec_id", "benchmark": "item_id", "pages": "page_id", "events": "event_id", "supplier": "s_suppkey"}
PROFILE_ATTRS = ("ucode", "dial", "nation", "region", "segment", "seg_code", "bal_band", "est", "postcode", "currency", "era", "cname")
PROFILE_HEADS = ("region", "currency", "nation", "seg_code", "segment", "era", "dial")
SUPPORT_RATIO = 1e-3
CONFIDENCE = 0.75

#: Similarity models as tables of pairs: the engine's SQL and, for the oracle, the definition over all pairs.
NAME_MATCH = "SELECT a.tid AS tid_t, b.tid AS tid_s FROM {profile} a JOIN {profile} b ON lower(a.cname) = lower(b.cname)"


def relations(spark: SparkSession, sf_dir: str, *names: str, models: dict[str, DataFrame] | None = None) -> Relations:
    frames = {}
    for n in names:
        frame = relation(spark, sf_dir, n)
        frames[n] = frame if n in RELATIONS else frame.withColumn("tid", F.col(TIDS[n]))
    return Relations(frames, models)


def profile_space(spark: SparkSession, sf_dir: str, attrs=PROFILE_ATTRS, heads=PROFILE_HEADS, pair_mode: str = "all", frame: DataFrame | None = None) -> RuleSpace:
    return RuleSpace("profile", relation(spark, sf_dir, "profile") if frame is None else frame, [equality(a) for a in attrs], list(heads), pair_mode)


def sigma_from_ratio(ratio: float, rows: int) -> int:
    return max(1, int(ratio * rows * rows))


def all_measures(space: RuleSpace, k: int, longest: int, samples: int = 2000) -> Combined:
    """Attribute and predicate non-overlap, Max-Min distance and tuple coverage, a quarter each; coverage is exact for up to three rules and sampled beyond."""
    return Combined([NonOverlap("attr", k, longest), NonOverlap("pred", k, longest), MaxMinDistance(), TupleCoverage(coverage_counter(space, k, samples), space.max_support())])


def one_row(spark: SparkSession, **values) -> DataFrame:
    return spark.createDataFrame([tuple(values.values())], list(values))


NATION_REGION, NATION_CURRENCY, SEGMENT_CODE = fd("profile", ["nation"], "region"), fd("profile", ["nation"], "currency"), fd("profile", ["segment"], "seg_code")
THREE: list[Rule] = [NATION_REGION, NATION_CURRENCY, SEGMENT_CODE]
