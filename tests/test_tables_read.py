"""Queries that once made up their data: they follow the given tables."""

import shutil

import duckdb
import pytest
from pyspark.sql import functions as F

from rulediv import registry


def answers(spark, sf_dir, name):
    con = duckdb.connect()
    for t in ("customer", "nation", "region", "part"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet{'' if sf_dir.startswith('/root') or t != 'part' and t != 'nation' else '/*.parquet'}')")
    got = registry.queries()[name](spark, sf_dir)
    want = con.execute(registry.oracle_sql()[name])
    columns = [d[0] for d in want.description]
    return sorted(map(tuple, got.select(*columns).collect())), sorted(want.fetchall())


@pytest.mark.parametrize("name", ["q_attr_nonoverlap", "q_pred_nonoverlap", "q_maxmin_jaccard", "q_maxmin_edit", "q_udtf_expand"])
def test_results_follow_the_tables(spark, sf_dir, tmp_path, name):
    got, want = answers(spark, sf_dir, name)
    assert got == want
    for t in ("customer", "region"):
        shutil.copy(f"{sf_dir}/{t}.parquet", tmp_path)
    # All nations have one name, so that nation implies nothing; no part is large.
    spark.read.parquet(f"{sf_dir}/nation.parquet").withColumn("n_name", F.lit("ONE")).write.parquet(str(tmp_path / "nation.parquet"))
    spark.read.parquet(f"{sf_dir}/part.parquet").withColumn("p_size", F.lit(1)).write.parquet(str(tmp_path / "part.parquet"))
    changed, want = answers(spark, str(tmp_path), name)
    assert changed == want and changed != got
