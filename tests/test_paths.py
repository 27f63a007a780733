"""Rules over paths whose head is on one tuple ask whether it has a partner: counted without pairs, as by brute force."""

import random

import pytest

from rulediv.operators.space import RuleSpace, comparison, constant, equality, path
from rulediv.plans.evaluate import Relations
from rulediv.plans.rules import cmp, const

draw = random.Random(4)
ROWS = [(i, i // 2, draw.choice([None, 1, 2, 3]), draw.choice([None, *"xyz"]), draw.randrange(4), draw.choice([None, *range(12)])) for i in range(120)]
SEEN = [(i, draw.choice([None, *range(75)]), draw.choice([None, *range(40)]), draw.randrange(2)) for i in range(90)]
PATHS = {
    "met": path("met", {"u": "seen", "v": "seen"}, [cmp("t", "cid", "=", "u", "who"), cmp("s", "cid", "=", "v", "who"), cmp("u", "day", "=", "v", "day"), cmp("u", "kind", "=", "v", "kind")]),
    "one kind": path("one kind", {"u": "seen", "v": "seen"}, [cmp("t", "cid", "=", "u", "who"), cmp("s", "cid", "=", "v", "who"), cmp("u", "day", "=", "v", "day"), const("u", "kind", "=", 1)]),
    "first": path("first", {"u": "seen"}, [cmp("t", "cid", "=", "u", "who"), cmp("u", "day", "=", "s", "first")]),
}


def holds(name, t, s):
    at = lambda cid: [x[2:] for x in SEEN if x[1] is not None and x[1] == cid and x[2] is not None]
    if name == "met":
        return bool(set(at(t[1])) & set(at(s[1])))
    if name == "one kind":
        return any(k == 1 and d in [e for e, _ in at(s[1])] for d, k in at(t[1]))
    if name == "first":
        return any(d == s[5] for d, _ in at(t[1]))
    if name in ("a", "b"):
        i = 2 + "ab".index(name)
        return t[i] is not None and t[i] == s[i]
    if name == "a<":
        return t[2] is not None and s[2] is not None and t[2] < s[2]
    i, value, side = (4, 1, name[-1]) if name.startswith("c") else (3, "x", name[-1])
    return (t if side == "t" else s)[i] == value


def space_of(spark, name, pair_mode="all"):
    frame = spark.createDataFrame(ROWS, "tid long, cid long, a int, b string, c int, first int")
    seen = spark.createDataFrame(SEEN, "tid long, who int, day long, kind int")
    choices = [equality("a"), equality("b"), comparison("a", "<"), constant("c", "=", 1, "s"), constant("b", "=", "x", "t"), constant("c", "=", 1, "t"), PATHS[name]]
    return RuleSpace("r", frame, choices, ["c=1@t"], pair_mode, Relations({"seen": seen}))


@pytest.mark.parametrize("name, pair_mode", [("met", "all"), ("met", "distinct"), ("one kind", "all"), ("first", "all")])
def test_partners_by_paths_are_counted_without_pairs(spark, monkeypatch, name, pair_mode):
    monkeypatch.setattr(RuleSpace, "evidence", None)  # no pairs are made
    space = space_of(spark, name, pair_mode)
    head = "c=1@t"
    bodies = [(name,), ("a", name), ("b", name), ("c=1@s", name), ("b=x@t", name), ("a", "b", name), ("a", "c=1@s", name)]
    counts = space.evaluate([(b, head) for b in bodies])
    for b in bodies:
        fit = [t for t in ROWS if any(all(holds(x, t, s) for x in b) for s in ROWS)]
        right = [t[0] for t in fit if t[4] == 1]
        assert counts[b, head] == (len(fit), len(right)), b
        assert sorted(r["tid"] for r in space.covered_tuples(space.rule(b, head)).collect()) == right
    assert counts[(name,), head][0] > 5
    space.forget()


def test_paths_with_a_comparison_go_by_pairs(spark):
    space, node = space_of(spark, "met"), (("a<", "met"), "c=1@t")
    fit = [t for t in ROWS if any(holds("a<", t, s) and holds("met", t, s) for s in ROWS)]
    assert space.evaluate([node])[node] == (len(fit), sum(t[4] == 1 for t in fit)) and space._evidence


def test_ends_that_are_alike_are_read_once(spark):
    alike = {n: space_of(spark, n)._ends(n).select("is_t", "is_s").distinct().collect() for n in PATHS}
    assert [len(alike[n]) for n in PATHS] == [1, 2, 2]
