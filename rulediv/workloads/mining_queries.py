"""Miners, variants and baselines over PROFILE, with oracles that unroll the greedy rounds in SQL."""

from __future__ import annotations

from rulediv.functions.diversity import Combined, MaxMinDistance, NoDiversity, NonOverlap, TupleCoverage
from rulediv.operators import denial
from rulediv.operators.coverage import CountedGain, ExactGain, SampledGain
from rulediv.operators.mine import ErrorCounts, NoRelevance, SatisfyingShare, SupportConfidence, WithModel, best_subset, mine_all_rules, mine_maxmin_two_runs, mine_then_greedy, mine_topk_diverse, mine_topk_relevance_only, pick_random_rules, rerank_mmr, swap_search
from rulediv.plans.evaluate import Relations
from rulediv.sources.planted import relation, relation_sql
from rulediv.workloads.common import CONFIDENCE, PROFILE_ATTRS, SUPPORT_RATIO, one_row, profile_space, sigma_from_ratio
from rulediv.workloads.quality_queries import batch_sql

QUERIES, ORACLES = {}, {}
K, LAM, MAX_LEN = 3, 1 / 3, 2
LONGEST = MAX_LEN + 1
UNIVERSE = "(SELECT count(*) * count(*) FROM p)"


def _setup(spark, sf_dir):
    space = profile_space(spark, sf_dir)
    return space, sigma_from_ratio(SUPPORT_RATIO, space.rows())


def diversity_of(kind: str, space, k: int = K, longest: int = LONGEST):
    if kind == "an":
        return NonOverlap("attr", k, longest)
    if kind == "pn":
        return NonOverlap("pred", k, longest)
    if kind == "ad":
        return MaxMinDistance("attr")
    if kind == "tc":
        return TupleCoverage(CountedGain(space), space.max_support())
    if kind == "tc_sampled":
        return TupleCoverage(SampledGain(space), space.max_support())
    if kind == "all":
        return Combined([diversity_of(x, space, k, longest) for x in ("an", "pn", "ad", "tc")])
    return NoDiversity()


def _frame(spark, found):
    rows = [(i + 1, f.rule.rule_id, len(f.body), int(f.spset_x), int(f.spset_rule), round(f.conf, 6)) for i, f in enumerate(found)]
    return spark.createDataFrame(rows, "rank int, rule_id string, len int, spset_x long, supp long, conf double")


def _diverse(kind, lam=LAM, relevance=None):
    def run(spark, sf_dir):
        space, sigma = _setup(spark, sf_dir)
        rel = relevance or SupportConfidence(space.max_support())
        return _frame(spark, mine_topk_diverse(space, K, sigma, CONFIDENCE, lam, rel, diversity_of(kind, space), MAX_LEN).rules)

    return run


def _unranked(spark, found):
    return _frame(spark, found).drop("rank")


def q_all_rules_minimal(spark, sf_dir):
    space, sigma = _setup(spark, sf_dir)
    return _unranked(spark, mine_all_rules(space, sigma, CONFIDENCE, MAX_LEN))


def q_all_rules_full(spark, sf_dir):
    space, sigma = _setup(spark, sf_dir)
    return _unranked(spark, mine_all_rules(space, sigma, CONFIDENCE, MAX_LEN, minimal_only=False))


QUERIES |= {"q_all_rules_minimal": q_all_rules_minimal, "q_all_rules_full": q_all_rules_full}

_VALID = f"""c AS MATERIALIZED ({batch_sql(MAX_LEN)}), p AS MATERIALIZED ({relation_sql('profile')}),
ok AS (SELECT rule_id, head, len, body, body | head_bit AS attrs, spset_x, spset_rule AS supp, spset_rule / spset_x::DOUBLE AS exact FROM c WHERE spset_rule >= greatest(1, floor({SUPPORT_RATIO} * {UNIVERSE})) AND spset_rule / spset_x::DOUBLE >= {CONFIDENCE} - 1e-12),
v AS MATERIALIZED (SELECT *, (supp / ({UNIVERSE})::DOUBLE + exact) / 2 AS rel FROM ok a WHERE NOT EXISTS (SELECT 1 FROM ok b WHERE b.head = a.head AND b.body <> a.body AND b.body & a.body = b.body))"""
_COLS = "rule_id, CAST(len AS INT) AS len, CAST(spset_x AS BIGINT) AS spset_x, CAST(supp AS BIGINT) AS supp, round(exact, 6) AS conf"
ORACLES["q_all_rules_minimal"] = f"WITH {_VALID} SELECT {_COLS} FROM v"
ORACLES["q_all_rules_full"] = f"WITH {_VALID} SELECT {_COLS} FROM ok"


def _pairs_sql() -> str:
    """Pairs of every valid rule, from a join on all equalities: (rule_id, t, s)."""
    same = " AND ".join(f"((v.attrs & {1 << i}) = 0 OR coalesce(a.{x} = b.{x}, false))" for i, x in enumerate(PROFILE_ATTRS))
    return f"pr AS MATERIALIZED (SELECT v.rule_id, a.tid AS t, b.tid AS s FROM v, p a, p b WHERE {same})"


def greedy_sql(kind: str, lam: float = LAM, with_relevance: bool = True, score: str = "v.rel") -> str:
    """The rounds one after the other, each a query for the best rule given those before; `score` is a rule's relevance."""
    unit = lam / K
    rel = f"{unit!r} * ({score})" if with_relevance else "0.0"
    parts = [_VALID] + ([_pairs_sql()] if kind in ("tc", "all") else [])
    for i in range(1, K + 1):
        before = [f"r{j}" for j in range(1, i)]
        used = " | ".join(f"(SELECT attrs FROM {b})" for b in before) or "0"
        overlap = f"-bit_count(v.attrs & ({used})) / {float(K * LONGEST)}"
        # A predicate of this space is an equality of one attribute, so predicates overlap as attributes do.
        jaccard = lambda a, b: f"(1 - bit_count({a} & {b}) / bit_count({a} | {b})::DOUBLE)"
        chosen = [f"(SELECT attrs FROM {b})" for b in before]
        now = "least(1.0" + "".join(f", {jaccard(x, y)}" for n, x in enumerate(chosen) for y in chosen[:n]) + ")"
        distance = f"(least({now}" + "".join(f", {jaccard('v.attrs', x)}" for x in chosen) + f") - {now})" if chosen else "0.0"
        new = f"(SELECT count(*) FROM pr x WHERE x.rule_id = v.rule_id AND NOT EXISTS (SELECT 1 FROM pr y WHERE y.rule_id IN ({', '.join(f'(SELECT rule_id FROM {b})' for b in before) or 'NULL'}) AND y.t = x.t AND y.s = x.s)) / ({UNIVERSE})::DOUBLE"
        gain = {"an": overlap, "pn": overlap, "ad": distance, "tc": new, "none": "0.0", "all": f"({overlap} + {overlap} + {distance} + {new}) / 4"}[kind]
        taken = " AND ".join(f"v.rule_id <> (SELECT rule_id FROM {b})" for b in before) or "true"
        parts.append(f"r{i} AS MATERIALIZED (SELECT * FROM (SELECT v.*, {rel} + {1 - lam!r} * ({gain}) AS score FROM v WHERE {taken}) ORDER BY round(score, 11) DESC, len, rule_id LIMIT 1)")
    return "WITH " + ",\n".join(parts) + " " + " UNION ALL ".join(f"SELECT CAST({i} AS INT) AS rank, {_COLS} FROM r{i}" for i in range(1, K + 1))


for _kind in ("an", "pn", "ad", "tc", "all"):
    QUERIES[f"q_topk_diverse_{_kind}"], ORACLES[f"q_topk_diverse_{_kind}"] = _diverse(_kind), greedy_sql(_kind)
def q_topk_diverse_tc_sampled(spark, sf_dir):
    """Coverage estimated from remembered samples, for one head."""
    space = profile_space(spark, sf_dir, ("nation", "segment", "currency", "region"), ("region",))
    sigma = sigma_from_ratio(SUPPORT_RATIO, space.rows())
    return _frame(spark, mine_topk_diverse(space, 2, sigma, CONFIDENCE, LAM, None, diversity_of("tc_sampled", space), MAX_LEN).rules)


QUERIES["q_topk_diverse_tc_sampled"] = q_topk_diverse_tc_sampled
QUERIES["q_topk_support_conf"], ORACLES["q_topk_support_conf"] = _diverse("none", 1.0), greedy_sql("none", 1.0)
QUERIES["q_topk_norel"], ORACLES["q_topk_norel"] = _diverse("an", LAM, NoRelevance()), greedy_sql("an", LAM, False)


def q_topk_nodiv(spark, sf_dir):
    space, sigma = _setup(spark, sf_dir)
    return _frame(spark, mine_topk_relevance_only(space, K, sigma, CONFIDENCE, None, MAX_LEN).rules)


def q_mine_then_greedy(spark, sf_dir):
    space, sigma = _setup(spark, sf_dir)
    return _frame(spark, mine_then_greedy(space, K, sigma, CONFIDENCE, LAM, None, diversity_of("an", space), MAX_LEN))


QUERIES |= {"q_topk_nodiv": q_topk_nodiv, "q_mine_then_greedy": q_mine_then_greedy}
ORACLES |= {"q_topk_nodiv": greedy_sql("none", 1.0), "q_mine_then_greedy": greedy_sql("an")}


def q_topk_diverse_scored(spark, sf_dir):
    """The miner with a scored model: its scores are fixed numbers of a rule's attributes, so that SQL knows them as well."""
    space, sigma = _setup(spark, sf_dir)
    fixed = lambda r: sum(1 << PROFILE_ATTRS.index(n) for n in set(r.parts)) * 7919 % 1009 / 1009
    relevance = WithModel(SupportConfidence(space.max_support()), fixed)
    return _frame(spark, mine_topk_diverse(space, K, sigma, CONFIDENCE, LAM, relevance, diversity_of("an", space), MAX_LEN).rules)


QUERIES["q_topk_diverse_scored"] = q_topk_diverse_scored
ORACLES["q_topk_diverse_scored"] = greedy_sql("an", score="0.5 * v.rel + 0.5 * ((v.attrs * 7919 % 1009) / 1009.0::DOUBLE)")


def q_topk_tc_exact(spark, sf_dir):
    """Tuple coverage without a fast estimate: pairs are built for every gain."""
    space = profile_space(spark, sf_dir, heads=("region", "era"))
    sigma = sigma_from_ratio(SUPPORT_RATIO, space.rows())
    return _frame(spark, mine_topk_diverse(space, 2, sigma, CONFIDENCE, LAM, None, TupleCoverage(ExactGain(Relations({"profile": space.frame})), space.max_support()), 1).rules)


def q_topk_error_counts(spark, sf_dir):
    """Relevance by ranks of the tuples in violation, without a model."""
    space, sigma = _setup(spark, sf_dir)
    found = mine_all_rules(space, sigma, CONFIDENCE, MAX_LEN)
    errors = space.errors([(f.body, f.head) for f in found])
    return _frame(spark, mine_topk_diverse(space, K, sigma, CONFIDENCE, LAM, ErrorCounts({f.rule.rule_id: errors[(f.body, f.head)][1] for f in found}), diversity_of("an", space), MAX_LEN).rules)


def q_topk_subinstance(spark, sf_dir):
    """Relevance by the largest part of the relation on which a rule holds."""
    space, sigma = _setup(spark, sf_dir)
    return _frame(spark, mine_topk_diverse(space, K, sigma, CONFIDENCE, LAM, SatisfyingShare(space), diversity_of("an", space), MAX_LEN).rules)


QUERIES |= {"q_topk_tc_exact": q_topk_tc_exact, "q_topk_error_counts": q_topk_error_counts, "q_topk_subinstance": q_topk_subinstance}


def q_trace(spark, sf_dir):
    """Every rule that the miner scored, deferred or removed, by round."""
    space, sigma = _setup(spark, sf_dir)
    return mine_topk_diverse(space, K, sigma, CONFIDENCE, LAM, None, diversity_of("an", space), MAX_LEN).trace_df(spark)


def q_random_k(spark, sf_dir):
    space, sigma = _setup(spark, sf_dir)
    return _unranked(spark, pick_random_rules(mine_all_rules(space, sigma, CONFIDENCE, MAX_LEN), K, 3))


def q_mmr(spark, sf_dir):
    """Re-ranking of all rules by relevance less the greatest Jaccard likeness of attributes."""
    space, sigma = _setup(spark, sf_dir)
    near = lambda a, b: len(a.attribute_cover & b.attribute_cover) / len(a.attribute_cover | b.attribute_cover)
    return _frame(spark, rerank_mmr(mine_all_rules(space, sigma, CONFIDENCE, MAX_LEN), K, 0.5, SupportConfidence(space.max_support()), near))


def q_swap_search(spark, sf_dir):
    space, sigma = _setup(spark, sf_dir)
    value, rules = swap_search(mine_all_rules(space, sigma, CONFIDENCE, MAX_LEN), K, LAM, SupportConfidence(space.max_support()), diversity_of("an", space), starts=20)
    return _frame(spark, sorted(rules, key=lambda f: f.key))


def q_maxmin_two_runs(spark, sf_dir):
    space, sigma = _setup(spark, sf_dir)
    return _frame(spark, mine_maxmin_two_runs(space, K, sigma, CONFIDENCE, LAM, SupportConfidence(space.max_support()), diversity_of("ad", space), MAX_LEN).rules)


def q_optimality_gap(spark, sf_dir):
    """Objective of the greedy rules, of the best subset and of swap search."""
    space, sigma = _setup(spark, sf_dir)
    rel, div = SupportConfidence(space.max_support()), diversity_of("an", space)
    found = mine_all_rules(space, sigma, CONFIDENCE, MAX_LEN)
    greedy = mine_topk_diverse(space, K, sigma, CONFIDENCE, LAM, rel, div, MAX_LEN).value
    return one_row(spark, greedy=round(greedy, 6), optimum=round(best_subset(found, K, LAM, rel, div)[0], 6), swap=round(swap_search(found, K, LAM, rel, div, 20)[0], 6))


def q_objective(spark, sf_dir):
    """Relevance, diversity and objective of the chosen rules under attribute non-overlap."""
    space, sigma = _setup(spark, sf_dir)
    rel, div = SupportConfidence(space.max_support()), diversity_of("an", space)
    found = mine_topk_diverse(space, K, sigma, CONFIDENCE, LAM, rel, div, MAX_LEN).rules
    total, spread = sum(rel(f) for f in found), div.value([f.rule for f in found])
    return one_row(spark, f_rel=round(total, 6), f_div=round(spread, 6), value=round(LAM / K * total + (1 - LAM) * spread, 6))


QUERIES |= {"q_trace": q_trace, "q_random_k": q_random_k, "q_mmr": q_mmr, "q_swap_search": q_swap_search, "q_maxmin_two_runs": q_maxmin_two_runs, "q_optimality_gap": q_optimality_gap, "q_objective": q_objective}
_chosen = greedy_sql("an").rsplit(" SELECT CAST(1 AS INT) AS rank", 1)[0]
ORACLES["q_objective"] = f"""{_chosen}, s AS (SELECT 1 AS i, attrs, rel FROM r1 UNION ALL SELECT 2, attrs, rel FROM r2 UNION ALL SELECT 3, attrs, rel FROM r3),
d AS (SELECT 1 - sum(greatest(n - 1, 0)) / {float(K * LONGEST)} AS v FROM (SELECT b, (SELECT count(*) FROM s WHERE (attrs >> b) & 1 = 1) AS n FROM range({len(PROFILE_ATTRS)}) x(b)))
SELECT round((SELECT sum(rel) FROM s), 6) AS f_rel, round(v, 6) AS f_div, round({LAM / K!r} * (SELECT sum(rel) FROM s) + {1 - LAM!r} * v, 6) AS value FROM d"""

DC_ATTRS = ("nation", "region", "segment", "seg_code")


def q_evidence_masks(spark, sf_dir):
    """Evidence of all pairs over equalities of four attributes: mask of those that hold, with its number of pairs."""
    return denial.evidence(relation(spark, sf_dir, "profile"), DC_ATTRS)


def q_denial_constraints(spark, sf_dir):
    """Minimal approximate denial constraints within an error rate of 5 %."""
    return denial.mine_denial_constraints(relation(spark, sf_dir, "profile"), DC_ATTRS, 0.05)


QUERIES |= {"q_evidence_masks": q_evidence_masks, "q_denial_constraints": q_denial_constraints}
_bits = " + ".join(f"CASE WHEN coalesce(a.{x} = b.{x}, false) THEN {1 << i} WHEN coalesce(a.{x} <> b.{x}, false) THEN {1 << i + len(DC_ATTRS)} ELSE 0 END" for i, x in enumerate(DC_ATTRS))
_ev = f"(SELECT CAST({_bits} AS BIGINT) AS mask, count(*) AS pairs FROM ({relation_sql('profile')}) a, ({relation_sql('profile')}) b WHERE a.tid <> b.tid GROUP BY ALL)"
ORACLES["q_evidence_masks"] = f"SELECT * FROM {_ev}"
_n = 2 * len(DC_ATTRS)
_clash = " OR ".join(f"(m & {(1 << i) | (1 << i + len(DC_ATTRS))}) = {(1 << i) | (1 << i + len(DC_ATTRS))}" for i in range(len(DC_ATTRS)))
ORACLES["q_denial_constraints"] = f"""WITH e AS MATERIALIZED (SELECT * FROM {_ev}), t AS (SELECT sum(pairs) AS n FROM e),
c AS (SELECT m, (SELECT coalesce(sum(pairs), 0) FROM e WHERE mask & m = m) AS bad FROM range(1, {1 << _n}) r(m) WHERE bit_count(m) <= 3 AND NOT ({_clash})),
ok AS (SELECT m, bad FROM c, t WHERE bad <= 0.05 * n)
SELECT CAST(m AS BIGINT) AS mask, CAST(bad AS BIGINT) AS violations FROM ok a WHERE NOT EXISTS (SELECT 1 FROM ok b WHERE b.m <> a.m AND b.m & a.m = b.m)"""
