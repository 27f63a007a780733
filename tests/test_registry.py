"""Queries against their SQL on the small tables, and the import without the corpus operators."""

import os
import shutil
import subprocess
import sys

import duckdb
import pytest

from rulediv import registry
from rulediv.sources.planted import BASE_TABLES

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
SOME = ["q_support_fd", "q_support_neq", "q_support_collective4", "q_model_name_match", "q_g2", "q_attr_corr", "q_topk_diverse_all", "q_denial_constraints", "q_resolve_entities", "q_asof_join", "q_range_join", "q_interval_join", "q_stream_tumbling", "q_stream_stream_join", "q_udtf_expand", "q_suggest_repairs", "q_label_pairs_g3"]


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf_dir, name):
    con = duckdb.connect()
    for t in BASE_TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    got = registry.queries()[name](spark, sf_dir)
    want = con.execute(registry.oracle_sql()[name])
    columns = sorted(got.columns)
    names = [d[0] for d in want.description]
    assert sorted(names) == columns
    plain = lambda v: round(float(v), 6) if isinstance(v, float) or type(v).__name__ == "Decimal" else v
    a = sorted((tuple(plain(r[c]) for c in columns) for r in got.collect()), key=str)
    b = sorted((tuple(plain(r[names.index(c)]) for c in columns) for r in want.fetchall()), key=str)
    assert a == b


def test_every_oracle_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries()) and len(registry.queries()) > 100


def test_imports_without_the_corpus_operators(tmp_path):
    shutil.copytree(os.path.join(ROOT, "rulediv"), tmp_path / "rulediv", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(os.path.join(ROOT, "__spark_entry__.py"), tmp_path)
    code = "import __spark_entry__ as e; assert len(e.queries()) > 100 and not any(n.startswith('op') and n[2].isdigit() for n in e.queries()); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={**os.environ, "PYTHONPATH": str(tmp_path)})
