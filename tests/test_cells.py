"""Counts that build no pairs of tuples: the plans' rows, and results against naive SQL."""

import duckdb
import pytest

from rulediv import registry
from rulediv.functions import errors
from rulediv.operators import apply
from rulediv.operators.coverage import exact_gain
from rulediv.plans import evaluate, naive_sql
from rulediv.plans.rules import fd, parse

ROWS = 1200
RULES = [
    parse("big(t), big(s): t.g = s.g & t.v < s.v -> t.b <> s.b", "one inequality, one <>"),
    parse("big(t), big(s): t.g = s.g & t.b <> s.b & t.c <> s.c -> t.v >= s.v", "two <>"),
    parse("big(t), big(s): t.g = s.g & t.v < s.v -> t.w <= s.w", "two inequalities"),
    parse("big(t), big(s), side(u), side(x): t.g = u.g & s.g = x.g & u.k = x.k -> t.b = s.b", "existential"),
    parse("big(t), big(s): t.g = s.g & s.b = 1 -> t.c = 1", "one pivot"),
]


@pytest.fixture(scope="module")
def big(spark):
    """Four groups of 300 rows with few values: about 360,000 pairs, of few cells."""
    rows = [(i, i % 4, i % 7 if i % 11 else None, i % 3, i % 5 if i % 13 else None, i % 2) for i in range(ROWS)]
    rels = evaluate.Relations({"big": spark.createDataFrame(rows, "tid long, g int, v int, b int, c int, w int").cache(), "side": spark.createDataFrame([(i, i % 4, i % 2) for i in range(8)], "tid long, g int, k int").cache()})
    con = duckdb.connect()
    for name, frame in rels.frames.items():
        con.register(name, frame.toPandas().convert_dtypes())
    return rels, con


def joined_rows(frame) -> int:
    """Rows that the joins of an executed plan gave, the most of one."""
    frame.collect()
    plan, most, todo = frame._jdf.queryExecution().executedPlan(), 0, []
    todo = [plan]
    while todo:
        node = todo.pop()
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            todo.append(node.executedPlan())
        elif kind.endswith("QueryStageExec"):
            todo.append(node.plan())
        elif kind == "ReusedExchangeExec":
            todo.append(node.child())
        if "Join" in kind or "CartesianProduct" in kind:
            most = max(most, node.metrics().apply("numOutputRows").value())
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return most


@pytest.mark.parametrize("r", RULES, ids=[r.name for r in RULES])
def test_no_join_gives_pairs_of_tuples(spark, big, r):
    rels, con = big
    frame = evaluate.stats(rels, r)
    assert joined_rows(frame) < ROWS * 5
    want = con.execute(naive_sql.stats(r, False, {"big": "tid", "side": "tid"}).replace("SELECT tid AS tid, *", "SELECT *")).fetchone()[1:]
    got = tuple(frame.first())[1:]
    assert got == (int(want[0]), int(want[1]), int(want[2]), want[3]) and got[0] > 100


def test_no_rows_have_no_cells(spark, big):
    rels = evaluate.Relations({**big[0].frames, "side": big[0]["side"].where("false")})
    assert evaluate.stats(rels, parse("big(t), big(s), side(u): t.g = s.g -> t.b = s.b")).first()["spset_x"] == 0


def test_sets_of_violations_are_counted_by_cells(spark, big):
    rels, con = big
    a, b = fd("big", ["g"], "v"), fd("big", ["g"], "b")
    found = apply.detect_cells(rels, [a, b])
    assert found.count() < 10 * ROWS
    sql = {r.rule_id: naive_sql.satisfying(r, "violations", False, {"big": "tid"}).replace("SELECT tid AS tid, *", "SELECT *") for r in (a, b)}
    for name, frame, word in (("common", apply.common_violations(found, a.rule_id, b.rule_id), "INTERSECT"), ("own", apply.own_violations(found, a.rule_id, b.rule_id), "EXCEPT"), ("all", apply.all_violations(found), "UNION")):
        want = con.execute(f"SELECT count(*), sum(tid_t) FROM (({sql[a.rule_id]}) {word} ({sql[b.rule_id]}))").fetchone()
        assert tuple(apply.summed(frame).first()) == tuple(int(x) for x in want), name


def test_gains_of_coverage_build_no_pairs_of_tuples(spark, big, monkeypatch):
    from rulediv.operators import coverage

    rels, con = big
    rules, seen = [fd("big", ["g"], "v"), fd("big", ["g"], "b"), fd("big", ["c"], "w")], []
    real = coverage.satisfying
    monkeypatch.setattr(coverage, "satisfying", lambda *a: seen.append(real(*a).count()) or real(*a))
    sql = [naive_sql.satisfying(r, "rule", False, {"big": "tid"}).replace("SELECT tid AS tid, *", "SELECT *") for r in rules]
    assert exact_gain(rels, rules[0], rules[1:]) == con.execute(f"SELECT count(*) FROM (({sql[0]}) EXCEPT (({sql[1]}) UNION ({sql[2]})))").fetchone()[0]
    assert len(seen) == 3 and max(seen) < 100_000 and exact_gain(rels, rules[0], []) > 10_000


def test_violations_of_a_head_with_a_constant(spark, big):
    assert errors.violations(big[0], parse("big(t), big(s): t.g = s.g & s.b = 1 -> t.c = 1")).count() > 0


def test_queries_equal_their_sql(spark, sf_dir):
    con = duckdb.connect()
    for name in ("customer", "nation", "region", "part"):
        con.execute(f"CREATE OR REPLACE VIEW {name} AS SELECT * FROM '{sf_dir}/{name}.parquet'")
    for name in ("q_violation_sets", "q_support_lt_in_block", "q_coverage_gain", "q_support_collective6"):
        got = registry.queries()[name](spark, sf_dir)
        want = con.execute(registry.oracle_sql()[name])
        columns = [d[0] for d in want.description]
        assert sorted(map(tuple, got.select(*columns).collect())) == sorted(want.fetchall()), name
