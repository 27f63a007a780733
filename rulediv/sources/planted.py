"""Planted relations: views of the base tables with known dependencies and arithmetic noise, in SQL that Spark and DuckDB read alike."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

BASE_TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

#: Relation, with its base tables as {name}.
RELATIONS = {
    "profile": """
SELECT c_custkey * 2 + copy AS tid, c_custkey AS cid,
  CASE WHEN copy = 1 AND c_custkey % 20 = 3 THEN upper(c_name) ELSE c_name END AS cname,
  CASE WHEN est < 1996 THEN NULL WHEN (c_custkey * 31 + copy * 17) % 50 = 0 THEN 'U0' ELSE concat('U', CAST(c_custkey AS STRING)) END AS ucode,
  CAST(10 + c_nationkey AS INT) AS dial, n_name AS nation,
  CASE WHEN (c_custkey * 7919 + 13 + copy) % 1000 < 30 THEN 'ASIA' ELSE r_name END AS region,
  c_mktsegment AS segment,
  CASE WHEN (c_custkey * 104729 + 7 + copy) % 1000 < 40 THEN 'BUI' ELSE substring(c_mktsegment, 1, 3) END AS seg_code,
  CAST(floor((c_acctbal + 1000) / 2200) AS INT) AS bal_band, est,
  CAST(c_nationkey * 10 + c_custkey % 7 AS INT) AS postcode,
  CASE WHEN (c_custkey * 613 + 29 + copy) % 1000 < 25 THEN 'C0' ELSE concat('C', CAST(r_regionkey AS STRING)) END AS currency,
  CASE WHEN (c_custkey * 997 + 3 + copy) % 1000 < 50 THEN NULL WHEN est >= 1998 THEN 'new' ELSE 'old' END AS era
FROM (SELECT *, CAST(1990 + c_custkey % 12 AS INT) AS est FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey) b
CROSS JOIN (SELECT 0 AS copy UNION ALL SELECT 1 AS copy) x
WHERE copy = 0 OR c_custkey % 10 = 3""",
    "parts": """
SELECT p_partkey AS tid, p_name AS pname, p_brand AS brand, p_type AS ptype, CAST(p_size AS INT) AS psize, p_retailprice AS price,
  split_part(p_name, ' ', 1) AS adj, split_part(p_name, ' ', 2) AS noun,
  CAST((CASE WHEN (p_partkey * 613 + 11) % 1000 < 35 THEN number + 1 ELSE number END) % 5 AS INT) AS maker,
  CASE WHEN (p_partkey * 31 + 5) % 1000 < 20 THEN 'L' WHEN p_size <= 10 THEN 'XS' WHEN p_size <= 20 THEN 'S' WHEN p_size <= 35 THEN 'M' ELSE 'L' END AS band,
  CAST(floor(p_retailprice / 10) AS INT) AS price_bin
FROM (SELECT *, CAST(split_part(p_brand, '#', 2) AS INT) AS number FROM {part}) b""",
    "spend": """
SELECT o_custkey AS tid, o_custkey AS cid, count(*) AS n_orders, CAST(floor(sum(CAST(o_totalprice AS DECIMAL(18, 2))) / 1000000) AS BIGINT) AS spend_m
FROM {orders} GROUP BY o_custkey""",
    "turns": """
SELECT conv_id * 100 + turn AS tid, conv_id, turn, CAST(turn % 2 AS INT) AS parity, role, CAST(length(text) AS INT) AS n_chars FROM {conversations}""",
    "eventfact": """
SELECT event_id AS tid, user_id, event_type, value, hour(ts) AS hr, CAST(user_id % 8 AS INT) AS shard,
  CAST(CASE WHEN (event_id * 7919 + 1) % 1000 < 20 THEN 0 ELSE user_id % 8 % 3 END AS INT) AS zone
FROM {events}""",
    "docfact": """
SELECT d.doc_id AS tid, lang, source, n_chars, substring(lower(text), 1, 30) AS prefix, quality, toxic
FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id""",
}


def relation_sql(name: str) -> str:
    """A relation's SQL over tables or views named like the base tables."""
    return RELATIONS[name].format(**{t: t for t in BASE_TABLES})


def base(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A planted relation, or a base table, as a DataFrame."""
    if name not in RELATIONS:
        return base(spark, sf_dir, name)
    used = [t for t in BASE_TABLES if "{" + t + "}" in RELATIONS[name]]
    return spark.sql(RELATIONS[name], **{t: base(spark, sf_dir, t) for t in used})
