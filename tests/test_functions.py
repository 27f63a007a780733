"""Errors, metrics, relevance, application and construction on small data."""

import numpy as np
import pytest

from rulediv.functions import errors, relevance
from rulediv.functions.metrics import error_coverage_ratio, error_dissimilarity, error_prf, t_test, violations_of
from rulediv.operators import apply, construct, denial
from rulediv.plans.evaluate import Relations
from rulediv.plans.rules import fd, parse
from rulediv.sources.planted import relation
from rulediv.workloads.common import NATION_REGION, THREE
from rulediv.workloads.quality_queries import checkpointing

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def rels(spark):
    return Relations({"profile": relation(spark, SF, "profile").cache()})


def test_known_error_counts(rels):
    assert [errors.measure(rels, NATION_REGION, m) for m in ("G1", "G2", "G3")] == [4_948, 1_181, 39]


def test_cover_is_a_cover_within_twice_the_least(spark, rels):
    cover = {r.tid for r in errors.g3_cover(rels, NATION_REGION, checkpointing(spark)).collect()}
    assert len(cover) <= 2 * 39
    assert all(r.tid_t in cover or r.tid_s in cover for r in errors.violations(rels, NATION_REGION).collect())


def test_metrics_goldens(spark, rels):
    one = errors.violations(rels, THREE[0]).first().tid_t
    truth = spark.createDataFrame([(one,)], "tid long")
    found = violations_of(rels, THREE, truth).cache()
    assert error_coverage_ratio(found, [THREE[0].rule_id]).first().ratio == round(4_948 / 42_738, 6)
    assert error_dissimilarity(found, 3).first().jd == pytest.approx(0.994372, abs=1e-6)
    assert error_prf(found, 1, "tuple").first().recall == 1
    assert int(found.agg({"w": "sum"}).first()[0]) == sum(errors.violations(rels, r).count() for r in THREE)


def test_t_distribution():
    assert t_test([1, 2, 3, 4, 5], [1, 2, 3, 4, 5])[1] == pytest.approx(1)
    t, p = t_test([0.0, 2.0], [0.0 + 4.30265 * 2**0.5, 2.0 + 4.30265 * 2**0.5])  # two degrees of freedom
    assert t == pytest.approx(-4.30265, rel=1e-4) and p == pytest.approx(0.05, rel=1e-3)


def test_relevance_model_learns_its_labels_and_keeps_its_bound(tmp_path):
    rng = np.random.default_rng(0)
    rules = [fd("r", list(rng.choice(list("abcdef"), rng.integers(1, 4), replace=False)), h) for h in "xyz" for _ in range(20)]
    worth = {"x": 3, "y": 1, "z": 0}
    scores = np.array([worth[r.head.left.attr] + len(r.body) / 10 for r in rules])
    pairs, labels = relevance.label_pairs(relevance.make_pairs(len(rules), 600, 1), scores)
    emb = relevance.text_embedding(sorted({n for r in rules for n in (*relevance.predicate_names(r)[0], relevance.predicate_names(r)[1])}), 16)
    model = relevance.RelevanceModel.fresh(emb, 16).fit(rules, pairs[:480], labels[:480], 60, rate=0.01)
    assert relevance.pair_accuracy(model, rules, pairs[480:], labels[480:]) > 0.85
    assert all(s <= model.params["top"] + 1e-9 for s in model.raw(rules)) and all(0 <= model.score(r) <= 1 for r in rules)
    model.save(str(tmp_path / "m.npz"))
    assert np.allclose(relevance.RelevanceModel.load(str(tmp_path / "m.npz")).raw(rules), model.raw(rules))
    assert (relevance.flip_labels(labels, 0.2) != labels).mean() == pytest.approx(0.2, abs=0.01)
    relevance.TextPairModel().fit(rules, pairs, labels)


def test_graph_embedding_has_a_vector_a_label(rels):
    frame = relevance.sample_tuples(rels["profile"], 100)
    edges = [tuple(e) for e in relevance.attribute_edges(frame, ["nation", "segment"]).collect()]
    assert set(relevance.train_graph_embedding(edges, 8, 2)) == {"nation", "segment"}


def test_repairs_entities_and_increments(spark, rels):
    fixed = apply.clean_with_known_rules(rels, "profile", [NATION_REGION])
    assert errors.measure(Relations({"profile": fixed}), NATION_REGION, "G1") == 0
    people = Relations({"p": spark.createDataFrame([(1, "a", "x"), (2, "a", "y"), (3, "b", "y"), (4, "c", None), (5, None, None)], "tid long, n string, m string")})
    got = {r.tid: r.entity for r in apply.resolve_entities(people, [fd("p", ["n"], "id"), fd("p", ["m"], "id")], checkpointing(spark)).collect()}
    assert got == {1: 1, 2: 1, 3: 1}
    keep = apply.IncrementalStats(NATION_REGION)
    state = keep.update(keep.state(rels["profile"].where("tid % 3 = 0")), rels["profile"].where("tid % 3 <> 0"))
    assert tuple(keep.stats(state).first())[1:3] == (111_292, 106_344)


def test_rules_survive_a_table(spark, tmp_path):
    rules = [NATION_REGION, parse("profile(t): t.est <= 1997 -> t.era = 'old'")]
    apply.save_rules(rules, spark, str(tmp_path / "rules"))
    assert set(apply.load_rules(spark, str(tmp_path / "rules"))) == set(rules)
    assert apply.implied([fd("r", ["a"], "b"), fd("r", ["a", "c"], "b")]) == [fd("r", ["a", "c"], "b")]


def test_graphical_lasso_is_optimal():
    """At the optimum the estimated covariance is within alpha of the given one, and equal to it less alpha where an entry is not zero."""
    rng = np.random.default_rng(0)
    a = rng.normal(size=4000)
    b = a + 1.5 * rng.normal(size=4000)
    c = b + 1.5 * rng.normal(size=4000)
    given = np.corrcoef([a, b, c, rng.normal(size=4000)])
    for alpha in (0.02, 0.1):
        theta = construct.graphical_lasso(given, alpha)
        off = np.linalg.inv(theta) - given
        assert np.abs(off).max() <= alpha + 1e-3 and abs(theta[0, 3]) < 0.02
        assert all(abs(abs(off[i, j]) - alpha) < 1e-3 for i in range(4) for j in range(4) if abs(theta[i, j]) > 1e-3)
    assert np.count_nonzero(np.abs(construct.graphical_lasso(given, 0.99)) > 1e-9) == 4


def test_denial_constraints_are_minimal(spark):
    frame = spark.createDataFrame([(i, i % 3, i % 3 * 10, i % 2) for i in range(30)], "tid long, a int, b int, c int")
    got = {r.mask for r in denial.mine_denial_constraints(frame, ("a", "b", "c"), 0.0).collect()}
    assert 0b001 | 0b010000 in got and 0b010 | 0b001000 in got  # equal a with different b, and the other way round
    assert not any(x != y and x & y == x for x in got for y in got)
