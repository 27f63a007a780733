"""Operator 7, mixing sources to target weights: capped water-filling, then seeded whole and fractional repetitions. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.llm.shared import own_names, plain_names, written

WEIGHTS = (5, 2, 1)
SHARE = 1.5
MAX_EPOCHS = 2
#: Hexadecimal digits of the ladder on which a fractional repetition is cut; a rung holds a 65,536th of a source.
RUNG_DIGITS = 4
SEED = 20_240_601
WORD = r"[^\x20\x09-\x0D]+"


def word_count(text):
    """Runs of characters other than ASCII white space; 0 for a null."""
    # A word starts where a blank precedes it: every run of blanks is one, and none is at either end.
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def rung_of(doc_id, seed: int):
    """A document's rung, from the MD5 of seed and id. Null ids share one."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("")))), 1, RUNG_DIGITS), 16, 10).cast("long")


def water_fill(sources: DataFrame, share: float = SHARE, epochs: int = MAX_EPOCHS, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """Targets of sources (source, source_size): weights repeat over the sources by code point, null last; a target is at most `epochs` times its source, and what is cut goes to the others by weight.

    Sources are ordered by the level at which they fill up, so the level that the others share follows from two running sums instead of rounds. One row a source: the window over all of them holds as many rows as there are sources."""
    order = Window.orderBy(F.col("source").asc_nulls_last())
    turn = F.row_number().over(order) - 1
    weight = F.element_at(F.array(*(F.lit(w) for w in weights)), (turn % len(weights)).cast("int") + 1).cast("long")
    weighed = sources.select("source", "source_size", weight.alias("weight"), (F.col("source_size") * epochs).alias("cap"))
    rising = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    everything = Window.partitionBy()
    summed = weighed.select(
        "*",
        (F.sum("cap").over(rising.rowsBetween(Window.unboundedPreceding, 0)) - F.col("cap")).alias("cap_before"),
        F.sum("weight").over(rising.rowsBetween(0, Window.unboundedFollowing)).alias("weight_left"),
        (F.sum("source_size").over(everything) * F.lit(share)).alias("wanted"),
    )
    # The level if exactly the sources before this one were full; it is the true one at the first source that stays below its cap.
    leveled = summed.select("*", ((F.col("wanted") - F.col("cap_before")) / F.col("weight_left")).alias("level"))
    open_level = F.min(F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.struct("cap_before", "level"))).over(everything)["level"]
    target = F.least(F.col("cap").cast("double"), F.coalesce(open_level * F.col("weight"), F.col("cap").cast("double")))
    return leveled.select("source", "source_size", "weight", target.alias("target"))


def plan_mix(docs: DataFrame, share: float = SHARE, epochs: int = MAX_EPOCHS, seed: int = SEED, weights: tuple[int, ...] = WEIGHTS) -> tuple[DataFrame, DataFrame]:
    """What each document's repetitions follow from: sizes (id, source, size, rung) and a small table a source (target, whole repetitions, the rung below which a document is taken once more, and the same for the last rung's ids).

    Documents stand on rungs by a seeded hash. A source's sizes are summed by rung before any exchange of rows; the whole rungs that fit its fractional repetition are taken, so no source is gathered in one place, however large it is."""
    sized = written(docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), rung_of(F.col("doc_id"), seed).alias("rung")), "sizes")
    rungs = sized.groupBy("source", "rung").agg(F.sum("size").alias("rung_size"))
    sources = written(water_fill(rungs.groupBy("source").agg(F.sum("rung_size").alias("source_size")), share, epochs, weights), "sources")
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0))
    shares = sources.select("source", "source_size", "target", whole.alias("whole"), (F.col("target") - whole * F.col("source_size")).alias("rest"))
    up = Window.partitionBy("source").orderBy("rung").rowsBetween(Window.unboundedPreceding, 0)
    climbed = rungs.select("source", "rung", F.sum("rung_size").over(up).alias("climbed"), "rung_size").join(shares.withColumnRenamed("source", "of"), F.col("source").eqNullSafe(F.col("of")))
    # A rung is taken if more than half of it fits.
    cut = climbed.where(F.col("climbed") - F.col("rung_size") / 2 <= F.col("rest")).groupBy("of").agg(F.max("rung").alias("last_rung"))
    plan = shares.join(cut, F.col("source").eqNullSafe(F.col("of")), "left").select(F.col("source").alias("plan_source"), "source_size", "target", "whole", F.coalesce("last_rung", F.lit(-1)).alias("last_rung"))
    return sized, written(plan, "mix-plan")


def repetitions():
    """How often a document of a plan row is taken."""
    return (F.col("whole") + F.when(F.col("rung") <= F.col("last_rung"), 1).otherwise(0)).cast("int")


def mix(docs: DataFrame, share: float = SHARE, epochs: int = MAX_EPOCHS, seed: int = SEED, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """doc_id, size, source_size, target, taken of every row.

    Nulls: a null text has size 0; a null source is a source of its own, the last; a null doc_id has a rung like any id. Rows that repeat an id share a rung and so are all taken equally often. A source without words has target 0. An empty table gives no row. Other columns are not read."""
    sized, plan = plan_mix(docs, share, epochs, seed, weights)
    return sized.join(plan, F.col("source").eqNullSafe(F.col("plan_source"))).select("doc_id", "size", "source_size", "target", (F.col("size") * repetitions()).cast("long").alias("taken"))


def take_mix(docs: DataFrame, share: float = SHARE, epochs: int = MAX_EPOCHS, seed: int = SEED, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """The mixed rows themselves: every row as often as the mix takes it, with its columns as they are."""
    _, plan = plan_mix(docs, share, epochs, seed, weights)
    plain, names = plain_names(docs, ("doc_id", "source"))
    placed = plain.withColumn("rung", rung_of(F.col("doc_id"), seed)).join(plan, F.col("source").eqNullSafe(F.col("plan_source")))
    often = placed.withColumn("turn", F.explode(F.sequence(F.lit(1), F.greatest(repetitions(), F.lit(1))))).where(F.col("turn") <= repetitions())
    return own_names(often, names)


#: The default mix for DuckDB; the level is found by trying every source as the first that stays open.
MIX_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
         CAST('0x' || substr(md5('20240601:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 4) AS BIGINT) AS rung
  FROM documents),
totals AS (SELECT coalesce(source, '') AS name, source IS NULL AS missing, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY ALL),
weighed AS (SELECT *, CASE (row_number() OVER (ORDER BY missing, name) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM totals),
levels AS (
  SELECT a.name, a.missing, CAST(1.5 AS DOUBLE) * (SELECT sum(source_size) FROM weighed) AS wanted,
         coalesce((SELECT sum(2 * b.source_size) FROM weighed b WHERE (2 * b.source_size / b.weight, b.missing, b.name) < (2 * a.source_size / a.weight, a.missing, a.name)), 0) AS full_caps,
         (SELECT sum(b.weight) FROM weighed b WHERE (2 * b.source_size / b.weight, b.missing, b.name) >= (2 * a.source_size / a.weight, a.missing, a.name)) AS open_weight,
         a.weight, a.source_size
  FROM weighed a),
level AS (SELECT min_by((wanted - full_caps) / open_weight, full_caps) AS v FROM levels WHERE (wanted - full_caps) / open_weight * weight <= 2 * source_size),
targets AS (SELECT name, missing, source_size, least(2.0::DOUBLE * source_size, coalesce(v * weight, 2.0::DOUBLE * source_size)) AS target FROM weighed, level),
shares AS (SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS whole FROM targets),
ladder AS (SELECT coalesce(source, '') AS name, source IS NULL AS missing, rung, sum(size) AS rung_size FROM sized GROUP BY ALL),
climbed AS (SELECT *, sum(rung_size) OVER (PARTITION BY name, missing ORDER BY rung) AS total FROM ladder),
cut AS (SELECT s.name, s.missing, max(rung) AS last_rung FROM climbed c JOIN shares s USING (name, missing) WHERE total - rung_size / 2 <= target - whole * source_size GROUP BY ALL)
SELECT doc_id, size, source_size, target, CAST(size * (whole + CASE WHEN rung <= coalesce(last_rung, -1) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM sized JOIN shares s ON coalesce(source, '') = s.name AND (source IS NULL) = s.missing LEFT JOIN cut ON cut.name = s.name AND cut.missing = s.missing
"""
