"""Rules of every kind that a space can hold, against their naive SQL; coverage estimates against exact gains."""

import random

import duckdb
import numpy as np
import pytest

from rulediv.functions.diversity import Combined, MaxMinDistance, NonOverlap, TupleCoverage
from rulediv.operators.coverage import ExactGain, SampledGain, UnionSketchGain, exact_gain, sampled_gain
from rulediv.operators.mine import Boundary, ErrorCounts, Found, SatisfyingShare, SupportConfidence, greedy_select, mine_all_rules, mine_topk_diverse
from rulediv.operators.space import RuleSpace, comparison, constant, equality, path, similar
from rulediv.plans import naive_sql
from rulediv.plans.evaluate import RANGES, running_sum
from rulediv.plans.rules import cmp
from rulediv.sources.planted import BASE_TABLES
from rulediv.workloads.common import TIDS, relations

SF = "/root/testdata/sf0.001"
HEADS = ["region", "est<=", "era=new@t", "currency"]


def mixed_space(spark, pair_mode="all"):
    names = spark.createDataFrame([(2 * i, 2 * j) for i in range(1, 60) for j in range(1, 60) if i % 7 == j % 7], "tid_t long, tid_s long")
    rels = relations(spark, SF, "profile", "nation", models={"alike": names})
    linked = path("linked", {"u": "nation", "v": "nation"}, [cmp("t", "nation", "=", "u", "n_name"), cmp("s", "nation", "=", "v", "n_name"), cmp("u", "n_regionkey", "=", "v", "n_regionkey")])
    choices = [equality("nation"), equality("region"), equality("segment"), equality("currency"), comparison("est", "<="), comparison("est", ">"), comparison("bal_band", "<>"), comparison("bal_band", "<"), constant("est", ">", 1995), constant("segment", "=", "BUILDING", "s"), constant("era", "=", "new", "s"), constant("era", "=", "new", "t"), similar("alike", "cname"), linked]
    return RuleSpace("profile", rels["profile"], choices, HEADS, pair_mode, rels), rels


def nodes_of(space, n, seed=0):
    out, queue = [], [((), h) for h in space.heads]
    for _ in range(2):
        queue = [(b, node[1]) for node in queue for b in space.children(*node)]
        out += queue
    return random.Random(seed).sample(out, min(n, len(out)))


@pytest.mark.parametrize("pair_mode", ["all", "distinct"])
def test_counts_of_mixed_rules_equal_naive_sql(spark, pair_mode):
    space, rels = mixed_space(spark, pair_mode)
    con = duckdb.connect()
    for t in BASE_TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    alike = rels.models["alike"].toPandas()
    con.register("alike", alike)
    nodes = nodes_of(space, 50)
    assert any(space.signature((*b, h)).order for b, h in nodes) and any("alike(cname)" in b for b, h in nodes) and any("linked" in b for b, h in nodes)
    counts = space.evaluate(nodes)
    for node in nodes:
        r = space.rule(*node)
        sql = naive_sql.stats(r, pair_mode == "distinct", TIDS, {"alike": "SELECT * FROM alike"})
        got = con.execute(f"SELECT spset_x, spset_rule FROM ({sql})").fetchone()
        assert tuple(int(x or 0) for x in got) == counts[node], node


def test_mining_a_mixed_space_equals_greedy_over_all(spark):
    space, _ = mixed_space(spark)
    sigma = max(1, int(1e-3 * space.rows() ** 2))
    found = mine_all_rules(space, sigma, 0.75, 2)
    assert {f.head for f in found} >= {"region", "est<=", "currency"} and all(f.supp >= sigma for f in found)
    for order in ("depth", "hybrid"):
        assert {f.rule.rule_id for f in mine_all_rules(space, sigma, 0.75, 2, order=order)} == {f.rule.rule_id for f in found}
    rel, div = SupportConfidence(space.max_support()), lambda: Combined([NonOverlap("attr", 4, 3), NonOverlap("pred", 4, 3), MaxMinDistance()])
    want = [f.rule.rule_id for f in greedy_select(found, 4, 1 / 3, rel, div())]
    assert [f.rule.rule_id for f in mine_topk_diverse(space, 4, sigma, 0.75, 1 / 3, rel, div(), 2).rules] == want


def test_a_boundary_passes_from_run_to_run(spark):
    """Two rounds, the boundary through its text, then two more: the choice of four rounds at once."""
    space, _ = mixed_space(spark)
    sigma, rel = max(1, int(1e-3 * space.rows() ** 2)), SupportConfidence(space.max_support())
    div = lambda: NonOverlap("attr", 4, 3)
    keep = frozenset({"dominance", "lazy", "expansion", "early"})
    whole = mine_topk_diverse(space, 4, sigma, 0.75, 0.3, rel, div(), 2, keep, scaled=False)
    first = mine_topk_diverse(space, 2, sigma, 0.75, 0.3, rel, div(), 2, keep, scaled=False)
    state = Boundary.from_json(first.boundary.to_json(), space)
    rest = mine_topk_diverse(space, 4, sigma, 0.75, 0.3, rel, div(), 2, keep, scaled=False, boundary=state, chosen=first.rules)
    assert [f.rule.rule_id for f in rest.rules] == [f.rule.rule_id for f in whole.rules] and rest.value == pytest.approx(whole.value)


def test_estimated_gains_are_near_exact_ones(spark):
    space, rels = mixed_space(spark)
    rules = [space.rule(b, h) for b, h in ((("nation",), "region"), (("region",), "currency"), (("nation", "est>1995"), "est<="), (("region", "bal_band<"), "currency"), (("alike(cname)",), "region"), (("linked", "segment"), "region"))]
    for i, r in enumerate(rules):
        chosen = [x for j, x in enumerate(rules) if j < i]
        exact = exact_gain(rels, r, chosen)
        value, error = sampled_gain(space, r, chosen, 3000, 5)
        assert abs(value - exact) <= 5 * error + 0.002 * exact + 1, (r.rule_id, value, exact, error)
    # Heads on one tuple cover tuples; all of so few are drawn.
    one, two = space.rule(("est", "era=new@s")[1:] + ("segment",), "era=new@t"), space.rule(("nation", "era=new@s"), "era=new@t")
    assert sampled_gain(space, one, [two], 5000)[0] == exact_gain(rels, one, [two])
    sketch = UnionSketchGain(rels)
    assert abs(sketch(rules[1], rules[:1]) - exact_gain(rels, rules[1], rules[:1])) < 0.05 * exact_gain(rels, rules[1], [])


def test_forty_rounds_of_coverage(spark):
    space, rels = mixed_space(spark)
    counter = SampledGain(space, 500)
    run = mine_topk_diverse(space, 40, 10, 0.6, 0.2, None, TupleCoverage(counter, space.max_support()), 2)
    assert run.status == "exhausted" and len(run.rules) >= 15
    first = [f.rule for f in run.rules[:3]]
    assert ExactGain(rels)(first[0], []) == pytest.approx(counter(first[0], []), rel=0.1, abs=50)


def test_errors_by_groups_and_measures_from_them(spark):
    from rulediv.functions import errors

    space, rels = mixed_space(spark)
    nodes = [(("nation",), "region"), (("segment",), "currency"), (("nation", "segment"), "currency"), (("nation", "est>1995"), "region"), (("segment", "era=new@s"), "era=new@t")]
    got = space.errors(nodes)
    for node in nodes[:4]:
        r = space.rule(*node)
        assert got[node][0] == errors.g1(rels, r).first()["g1"] and got[node][1] == errors.violations(rels, r).selectExpr("explode(array(tid_t, tid_s)) AS x").distinct().count()
    for node in nodes[:3]:
        assert got[node][2] == errors.g3_fd(rels, space.rule(*node)).first()["g3"]
    r = space.rule(*nodes[4])
    assert got[nodes[4]][0] == errors.violations(rels, r).count()
    found = [Found.of(space, n, c) for n, c in space.evaluate(nodes[:3]).items()]
    share = SatisfyingShare(space)
    assert [share(f) for f in found] == [1 - got[(f.body, f.head)][2] / space.rows() for f in found]
    ranks = ErrorCounts({f.rule.rule_id: got[(f.body, f.head)][1] for f in found})
    assert max(map(ranks, found)) == 1.0


def test_running_sums_over_ranges(spark):
    rng = np.random.default_rng(0)
    values = sorted(set(rng.integers(0, 100_000, 3 * RANGES).tolist()))
    df = spark.createDataFrame([(k, v, v % 7) for k in ("a", None) for v in values], "k string, v int, n int")
    for ascending in (True, False):
        total, want = 0, {}
        for v in values if ascending else values[::-1]:
            total += v % 7
            want[v] = total
        got = running_sum(df, ["k"], "v", "n", "upto", ascending).collect()
        assert len(got) == 2 * len(values) and all(int(r["upto"]) == want[r["v"]] for r in got)
    assert running_sum(df.limit(0), [], "v", "n", "upto").count() == 0
