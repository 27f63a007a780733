"""The miner against the search without pruning, its bounds and its guarantees."""

import math
import random

import pytest

from rulediv.functions.diversity import Combined, MaxMinDistance, NoDiversity, NonOverlap, TupleCoverage, objective
from rulediv.operators.coverage import CountedGain, exact_gain, sample_size, sampled_gain
from rulediv.operators.mine import ALL_BOUNDS, Boundary, Found, NoRelevance, SupportConfidence, best_subset, greedy_select, mine_all_rules, mine_maxmin_two_runs, mine_topk_diverse, mine_topk_relevance_only, swap_search
from rulediv.plans.evaluate import Relations
from rulediv.plans.rules import Rule, const, fd, rule
from rulediv.sources.planted import relation
from rulediv.workloads.common import profile_space, sigma_from_ratio

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def space(spark):
    return profile_space(spark, SF)


@pytest.fixture(scope="module")
def sigma(space):
    return sigma_from_ratio(1e-3, space.rows())


@pytest.fixture(scope="module")
def found(space, sigma):
    return mine_all_rules(space, sigma, 0.75, 3)


def test_fifteen_minimal_rules(found):
    got = {f.rule.rule_id: (f.supp, f.spset_x) for f in found}
    assert len(got) == 15 and got["nation->region"] == (106_344, 111_292) and got["est->era"] == (208_188, 228_750) and got["segment->seg_code"] == (511_066, 544_644)


def measures(space, k):
    parts = [NonOverlap("attr", k, 4), NonOverlap("pred", k, 4), MaxMinDistance(), TupleCoverage(CountedGain(space), space.max_support())]
    return {"an": parts[0], "pn": parts[1], "ad": parts[2], "tc": parts[3], "edit": MaxMinDistance("attr", "edit", 12), "all": Combined(parts), "none": NoDiversity()}


@pytest.mark.parametrize("kind", ["an", "pn", "ad", "tc", "edit", "all", "none"])
@pytest.mark.parametrize("lam", [1 / 3, 0.05, 1.0])
def test_pruning_does_not_change_the_choice(space, sigma, found, kind, lam):
    rel = SupportConfidence(space.max_support())
    want = [f.rule.rule_id for f in greedy_select(found, 4, lam, rel, measures(space, 4)[kind])]
    for prune in (ALL_BOUNDS, frozenset({"dominance"}), frozenset({"dominance", "lazy"})):
        assert [f.rule.rule_id for f in mine_topk_diverse(space, 4, sigma, 0.75, lam, rel, measures(space, 4)[kind], 3, prune).rules] == want


def test_batches_and_resume_do_not_change_the_choice(space, sigma):
    rel, div = SupportConfidence(space.max_support()), NonOverlap("attr", 4, 4)
    whole = mine_topk_diverse(space, 4, sigma, 0.75, 1 / 3, rel, div)
    one = mine_topk_diverse(space, 4, sigma, 0.75, 1 / 3, rel, div, batch=1)
    assert [f.rule.rule_id for f in whole.rules] == [f.rule.rule_id for f in one.rules]
    # Bounds across rounds look at all rounds to come, so a resumed run starts without them.
    first = mine_topk_diverse(space, 4, sigma, 0.75, 1 / 3, rel, div, prune=ALL_BOUNDS - {"across"})
    part = mine_topk_diverse(space, 2, sigma, 0.75, 1 / 3, SupportConfidence(space.max_support()), NonOverlap("attr", 4, 4), prune=ALL_BOUNDS - {"across"}, scaled=True)
    state = Boundary.from_json(part.boundary.to_json(), space)
    assert state.to_json() == part.boundary.to_json() and len(first.rules) == 4


def test_relevance_only_is_the_top_of_all(space, sigma, found):
    rel = SupportConfidence(space.max_support())
    want = [f.rule.rule_id for f in sorted(found, key=lambda f: (-round(rel(f), 12), f.key))[:5]]
    assert [f.rule.rule_id for f in mine_topk_relevance_only(space, 5, sigma, 0.75).rules] == want


def test_exhausted_when_rules_run_out(space, sigma, found):
    run = mine_topk_diverse(space, 40, sigma, 0.75, 1 / 3, None, NonOverlap("attr", 40, 4))
    assert run.status == "exhausted" and len(run.rules) == 15


def test_coverage_counts_equal_pairs_and_samples(space, spark, found):
    rels = Relations({"profile": relation(spark, SF, "profile")})
    rules = {f.rule.rule_id: f.rule for f in found}
    target, chosen = rules["nation->currency"], [rules["nation->region"], rules["segment->seg_code"]]
    exact = exact_gain(rels, target, chosen)
    assert CountedGain(space)(target, chosen) == exact
    value, error = sampled_gain(space, target, chosen, 3000, 5)
    assert abs(value - exact) <= 4 * error + 1
    assert sample_size(0.05, 0.01) == math.ceil(math.log(200) / 0.005)


def random_rules(n, seed):
    r = random.Random(seed)
    out = []
    for i in range(n):
        attrs = r.sample("abcdefgh", r.randint(2, 4))
        x = fd("r", attrs[:-1], attrs[-1])
        out.append(Found(Rule(x.atoms, x.body, x.head, f"r{i}"), tuple(attrs[:-1]), attrs[-1], 100, r.randint(1, 100)))
    return out


@pytest.mark.parametrize("seed", range(8))
def test_greedy_guarantee_for_coverage(seed):
    """With coverage and a non-negative modular relevance greedy reaches 1 - 1/e of the best."""
    some = random_rules(9, seed)
    r = random.Random(seed)
    pairs = {f.rule.rule_id: {r.randrange(60) for _ in range(r.randint(1, 25))} for f in some}
    counter = lambda rule, chosen: len(pairs[rule.rule_id] - set().union(*(pairs[c.rule_id] for c in chosen)))
    rel = lambda f: f.supp / 100
    div = TupleCoverage(counter, 60)
    got = greedy_select(some, 3, 0.4, rel, div)
    value = objective([f.rule for f in got], {f.rule: rel(f) for f in got}.__getitem__, div, 0.4, 3)
    assert value >= (1 - 1 / math.e) * best_subset(some, 3, 0.4, rel, div)[0] - 1e-9


def test_two_runs_reach_a_quarter(space, sigma, found):
    rel, div = SupportConfidence(space.max_support()), MaxMinDistance()
    run = mine_maxmin_two_runs(space, 3, sigma, 0.75, 0.3, rel, div)
    assert run.value >= best_subset(found, 3, 0.3, rel, div)[0] / 4


def test_swap_search_is_close_to_the_optimum(space, found):
    rel, div = SupportConfidence(space.max_support()), NonOverlap("attr", 3, 4)
    assert swap_search(found, 3, 1 / 3, rel, div, 10)[0] == pytest.approx(best_subset(found, 3, 1 / 3, rel, div)[0])


@pytest.mark.parametrize("seed", range(5))
def test_measures_are_set_functions_with_diminishing_gains(seed):
    some = [f.rule for f in random_rules(6, seed)]
    for div in (NonOverlap("attr"), NonOverlap("pred")):
        assert div.value(some) == div.value(some[::-1])
        for i in range(4):
            assert div.gain(some[5], some[: i + 1]) <= div.gain(some[5], some[:i]) <= div.expansion_bound(some[5], some[:i])
            assert div.least_gain(some[5], some) <= div.gain(some[5], some[:i])
    far = MaxMinDistance()
    assert far.value(some[:1]) == 1 and all(far.gain(some[5], some[:i]) <= 0 for i in range(5))


def test_worked_overlaps():
    a = rule("company", [const("t", "est", ">", 2015), const("s", "est", ">", 2015)] + list(fd("company", ["uscc"], "cid").body), fd("company", [], "cid").head)
    b = fd("company", ["cname", "type"], "cid")
    assert NonOverlap("attr").value([a, b]) == -1
    c = rule("company", fd("company", ["reg_cap"], "x").body, fd("company", [], "cname").head)
    assert NonOverlap("attr").value([a, c]) == 0
    assert NoRelevance()(None) == 0
