"""Counts by codes: in tasks dealt by an attribute, from cuboids, and by roll-ups give the same; no cells are repeated for keys."""

import random

import pytest

from rulediv.functions.metrics import ErrorTable, violations_of
from rulediv.operators import coverage
from rulediv.operators import space as spaces
from rulediv.operators.space import RuleSpace, constant, equality
from rulediv.plans.evaluate import Relations
from rulediv.plans.rules import fd


@pytest.fixture(scope="module")
def frame(spark):
    draw = random.Random(3)
    rows = [(i, draw.choice([None, *range(40)]), draw.randrange(3), draw.choice(["x", "y", None]), draw.choice([1.5, -0.0, 0.0, None]), draw.randrange(60) if i % 3 else 7) for i in range(900)]
    return spark.createDataFrame(rows, "tid long, a int, b int, c string, d double, e int").cache()


def space_of(frame, pair_mode):
    return RuleSpace("r", frame, [*(equality(x) for x in "abcde"), constant("b", "=", 1, "t"), constant("c", "=", "x", "s"), constant("b", "=", 2)], ["c", "d", "b=1@t"], pair_mode)


@pytest.mark.parametrize("limits", [(1 << 17, 64, 1 << 19), (300, 4, 1 << 19), (300, 4, 20)])
def test_counts_by_codes_equal_rollups(spark, frame, monkeypatch, limits):
    pair_mode = "distinct" if limits[1] == 4 and limits[2] > 20 else "all"
    nodes = [(b, h) for h in ("c", "d", "b=1@t") for b in (("a",), ("a", "b", "e"), ("b=2",), ("a", "b=2"), ("a", "c=x@s"), ("e", "b=1@t")) if h not in b]
    plain = [n for n in nodes if n[1] != "b=1@t" and not set(n[0]) & {"c=x@s", "b=1@t"}]
    with monkeypatch.context() as m:
        m.setattr(RuleSpace, "_coded", lambda self, x, heads=None, kind="sums": (None, x) if heads is None else ([], None, list(range(len(x)))))
        space = space_of(frame, pair_mode)
        want, errors = space.evaluate(nodes), space.errors(plain)
    for name, value in zip(("TASK_CELLS", "TASK_KEYS", "HOT_CELLS"), limits):
        monkeypatch.setattr(spaces, name, value)
    space = space_of(frame, pair_mode)
    assert space.evaluate(nodes) == want and space.errors(plain) == errors


@pytest.mark.parametrize("limit, fine", [(1 << 17, 128), (300, 30), (300, 0)])
def test_error_table_by_agreement_equals_that_of_pairs(spark, frame, monkeypatch, limit, fine):
    monkeypatch.setattr(spaces, "TASK_CELLS", limit)
    monkeypatch.setattr(spaces, "FINE", fine)
    monkeypatch.setattr("rulediv.operators.coded.PAIRS", 5000)
    truth = frame.where("tid % 7 = 0").select("tid")
    rules = [fd("r", list(body), head) for body, head in (("a", "c"), ("ae", "c"), ("a", "d"), ("e", "b"), ("bc", "d"), ("ab", "e"))]
    rels, names = Relations({"r": frame}), [r.rule_id for r in rules]
    slow = ErrorTable(violations_of(rels, rules, truth), truth.count())
    with monkeypatch.context() as m:
        m.setattr("rulediv.functions.metrics.violations_of", None)  # no violations are made
        fast = ErrorTable.of(rels, rules, truth, truth.count())
    order = lambda rows: sorted((sorted(r), real, w) for r, real, w in rows)
    assert order(fast.pairs) == order(slow.pairs)
    assert order(fast.tuples) == order(t for t in slow.tuples if t[1])
    for some in (names[:1], names[1:4], names):
        assert fast.prf(some) == pytest.approx(slow.prf(some)) and fast.coverage(some) == pytest.approx(slow.coverage(some)) and fast.dissimilarity(some) == pytest.approx(slow.dissimilarity(some))


def test_samples_and_exact_gains_of_equalities_come_from_agreements(frame, monkeypatch):
    space, rels = RuleSpace("r", frame, [equality(x) for x in "abcde"], ["c", "d"]), Relations({"r": frame})
    rules = [space.rule(b, h) for b, h in ((("a",), "c"), (("e",), "c"), (("b",), "d"), (("a", "e"), "d"))]
    gains = [coverage.exact_gain(rels, r, rules[:i]) for i, r in enumerate(rules)]
    for slow in ("_sample_plain", "exact_gain"):
        monkeypatch.setattr(coverage, slow, None)  # no pairs are made
    exact, sampled = coverage.ExactGain(rels, space), coverage.SampledGain(space, 4000)
    assert [exact(r, rules[:i]) for i, r in enumerate(rules)] == gains
    for i, r in enumerate(rules):
        near, error = sampled(r, rules[:i]), coverage.gain_from(space, sampled.samples[r.rule_id], rules[:i])[1]
        assert abs(near - gains[i]) <= 5 * error + 1e-9
    assert sum(space.agreements()[0]) == 900**2


def test_rules_of_equalities_are_counted_from_agreements(frame, monkeypatch):
    fresh = lambda: RuleSpace("r", frame, [equality(x) for x in "abcde"], ["c", "d"])
    nodes = [(b, h) for h in "cd" for b in (("a",), ("b",), ("a", "b"), ("a", "b", "e"), ("b", "d", "e"), ("c", "d")) if h not in b]
    want, counted = fresh().evaluate(nodes), fresh()
    counted.agreements()
    for slow in ("_coded", "_by_groups", "_agree"):
        monkeypatch.setattr(RuleSpace, slow, None)  # no job counts a rule
    for space in (counted, counted.again(), counted.again(["d"])):
        assert space.evaluate(nodes) == want and len(space._known) == len({x for n in nodes for x in space._wanted(n)})
    assert counted.again(["d"]).heads == ["d"] and not counted.again()._known


def test_usefulness_draws_from_numbers_of_pairs():
    table = ErrorTable.__new__(ErrorTable)
    table.pairs, table.tuples, table.planted = [(frozenset("ab"), True, 4.0), (frozenset("a"), False, 3.0), (frozenset("b"), False, 10.0**12), (frozenset("c"), True, 1.0)], [], 9
    assert [table.useful(x) for x in "abcd"] == [1, 0, 1, 0]


def test_agreements_are_counted_from_narrowed_cells(spark, monkeypatch):
    # 400 cells that a number tells apart, 6 without it, though the others' values might have many more: one task has these.
    monkeypatch.setattr(spaces, "TASK_CELLS", 8)
    monkeypatch.setattr(spaces, "FINE", 10)
    rows = [(i, i // 2, i % 6, i % 6 * 2, i % 3) for i in range(400)]
    space, read = RuleSpace("r", spark.createDataFrame(rows, "tid long, own int, b int, c int, d int"), [equality(x) for x in ("own", "b", "c", "d")], ["c"]), []
    known = spaces.coded.sums
    monkeypatch.setattr(spaces.coded, "sums", lambda dealt, *rest: read.append(dealt.rdd.getNumPartitions()) or known(dealt, *rest))
    counts = space.agreements()[0]
    assert read and max(read) == 1
    assert counts == [sum(sum(1 << i for i, a in enumerate("bcd" + "o") if x["obcd".index(a) + 1] == y["obcd".index(a) + 1]) == m for x in rows for y in rows) for m in range(16)]
