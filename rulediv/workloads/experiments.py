"""The experiments over PROFILE: methods compared by time, rules examined, objective, accuracy of the learned relevance, errors found and their dissimilarity, each over sweeps of one parameter.

Methods: `full` has support, confidence and the learned model for relevance, and all four measures of diversity; `relevance only` has its own subjective model and no diversity; `no diversity` the full relevance in one pass with a heap; `no relevance` diversity alone; `AN`, `PN`, `AD`, `TC` the full relevance with one measure; `TC exact` coverage without the fast estimate; `no pruning` mines all rules first; `exhaustive` and `random` return all rules and k of them at random."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark import inheritable_thread_target
from pyspark.sql import functions as F

from rulediv.functions import relevance as rel
from rulediv.functions.diversity import Combined, MaxMinDistance, NonOverlap, TupleCoverage, objective
from rulediv.functions.metrics import ErrorTable, t_test
from rulediv.operators.apply import clean_with_known_rules
from rulediv.operators.coverage import ExactGain, SampledGain
from rulediv.operators.denial import mine_denial_constraints
from rulediv.operators.mine import NoRelevance, mine_all_rules, mine_then_greedy, mine_topk_diverse, mine_topk_relevance_only, pick_random_rules, swap_search
from rulediv.plans.evaluate import Relations
from rulediv.sources.planted import relation
from rulediv.workloads.common import PROFILE_HEADS, SEGMENT_CODE, all_measures, profile_space, sigma_from_ratio
from rulediv.workloads.quality_queries import planted_errors
from rulediv.workloads.relevance_queries import accuracies, learned_relevance, relevance_model, subjective

QUERIES, ORACLES = {}, {}
SCHEMA = "parameter string, value double, method string, seconds double, examined long, rules int, relevance double, diversity double, objective double"
SAMPLES = 1000  # of each rule's pairs, for tuple coverage
AT_ONCE = 8  # samples of the t-test whose jobs run side by side


def _shown_diversity(k, max_len):
    """What diversity is reported by: both non-overlaps and the distance."""
    return Combined([NonOverlap("attr", k, max_len + 1), NonOverlap("pred", k, max_len + 1), MaxMinDistance()])


def run_method(spark, sf_dir, method, space, k, sigma, eta, lam, max_len, model=None):
    """Rules of a method, the number of rules it counted, and its seconds; models are trained before."""
    relevance = learned_relevance(spark, sf_dir, space, model)
    own = learned_relevance(spark, sf_dir, space, subjective(spark, sf_dir)) if method == "relevance only" else None
    one = {"AN": lambda: NonOverlap("attr", k, max_len + 1), "PN": lambda: NonOverlap("pred", k, max_len + 1), "AD": lambda: MaxMinDistance(), "TC": lambda: TupleCoverage(SampledGain(space, SAMPLES), space.max_support()), "TC exact": lambda: TupleCoverage(ExactGain(Relations({space.relation: space.frame}), space), space.max_support())}
    began = time.time()
    every = lambda: all_measures(space, k, max_len + 1, SAMPLES)
    if method == "full" or method in one:
        run = mine_topk_diverse(space, k, sigma, eta, lam, relevance, one[method]() if method in one else every(), max_len)
    elif method == "no relevance":
        run = mine_topk_diverse(space, k, sigma, eta, lam, NoRelevance(), every(), max_len)
    elif method in ("no diversity", "relevance only"):
        run = mine_topk_relevance_only(space, k, sigma, eta, own or relevance, max_len)
    elif method == "denial constraints":
        found = mine_denial_constraints(space.frame, ("nation", "region", "segment", "seg_code"), 1 - eta).collect()
        return [], len(found), time.time() - began
    else:
        found = mine_then_greedy(space, k, sigma, eta, lam, relevance, every(), max_len) if method == "no pruning" else mine_all_rules(space, sigma, eta, max_len)
        found = pick_random_rules(found, k, 1) if method == "random" else found
        return found, len(space._known), time.time() - began
    return run.rules, run.stats["evaluated"], time.time() - began


def scores(spark, sf_dir, found, space, k, lam, max_len):
    """Mean learned relevance, diversity and objective of rules."""
    if not found:
        return 0.0, 0.0, 0.0
    model, spread = relevance_model(spark, sf_dir), _shown_diversity(k, max_len)
    rules = [f.rule for f in found]
    known = {r.rule_id: model.score(r) for r in rules}
    return sum(known.values()) / k, spread.value(rules), objective(rules, lambda r: known[r.rule_id], spread, lam, k)


def counted_space(spark, sf_dir, frame=None, heads=PROFILE_HEADS):
    """A space whose pairs are counted by what they agree on, from which runs (`again`) take all their counts, and the seconds of that."""
    began = time.time()
    space = profile_space(spark, sf_dir, heads=heads, frame=frame)
    space.agreements()
    space.rows()
    return space, time.time() - began


def sweep(spark, sf_dir, parameter, values, methods, k=10, ratio=1e-3, eta=0.75, lam=1 / 3, max_len=2, repeats=1):
    """A row for each value of one parameter and method, its seconds the mean of `repeats` runs. Pairs of a relation are counted once, by what they agree on; the seconds of each run that takes its counts from there include the seconds of that count. Beyond that runs share nothing."""
    rows, whole = [], None
    relevance_model(spark, sf_dir)
    for v in values:
        now = {"k": k, "ratio": ratio, "eta": eta, "lam": lam, "max_len": max_len, "share": 1.0, "partitions": None} | {parameter: v}
        frame = relation(spark, sf_dir, "profile")
        if now["share"] < 1:
            frame = frame.where(F.pmod(F.xxhash64("tid"), F.lit(1000)) < int(1000 * now["share"]))
        if now["partitions"]:
            frame = frame.repartition(int(now["partitions"]))
        if whole is None or parameter in ("share", "partitions"):
            if whole is not None:
                whole.cells.unpersist()
            whole, counting = counted_space(spark, sf_dir, frame)
        for method in methods:
            seconds = []
            for _ in range(repeats):
                space = whole.again()
                found, examined, took = run_method(spark, sf_dir, method, space, int(now["k"]), sigma_from_ratio(now["ratio"], space.rows()), now["eta"], now["lam"], int(now["max_len"]))
                seconds.append(took if method == "denial constraints" else took + counting)
            shown = scores(spark, sf_dir, found[: int(now["k"])], space, int(now["k"]), now["lam"], int(now["max_len"]))
            rows.append((parameter, float(v), method, round(sum(seconds) / repeats, 3), int(examined), len(found), *(round(float(x), 6) for x in shown)))
    if whole is not None:
        whole.cells.unpersist()
    return spark.createDataFrame(rows, SCHEMA)


# Scalability
QUERIES["q_exp_vary_k"] = lambda s, d: sweep(s, d, "k", [1, 5, 10, 20, 40], ["full", "relevance only", "no diversity", "no relevance", "no pruning", "exhaustive", "denial constraints"])
QUERIES["q_exp_vary_support"] = lambda s, d: sweep(s, d, "ratio", [1e-1, 1e-3, 1e-6, 1e-8], ["full", "no pruning", "exhaustive"])
QUERIES["q_exp_vary_confidence"] = lambda s, d: sweep(s, d, "eta", [0.75, 0.8, 0.85, 0.9, 0.95], ["full", "no pruning", "exhaustive"])
QUERIES["q_exp_vary_partitions"] = lambda s, d: sweep(s, d, "partitions", [1, 2, 4, 8], ["full"])
QUERIES["q_exp_vary_size"] = lambda s, d: sweep(s, d, "share", [0.2, 0.4, 0.6, 0.8, 1.0], ["full", "no pruning", "exhaustive"])
QUERIES["q_exp_vary_length"] = lambda s, d: sweep(s, d, "max_len", [1, 2, 3], ["full", "no pruning", "exhaustive"])
QUERIES["q_exp_vary_diversity"] = lambda s, d: sweep(s, d, "k", [5], ["full", "no diversity", "AN", "PN", "AD", "TC", "TC exact"], max_len=1)
# Overall score and weight
QUERIES["q_exp_overall"] = lambda s, d: sweep(s, d, "k", [10], ["full", "relevance only", "random", "no diversity", "no relevance"])
QUERIES["q_exp_vary_weight"] = lambda s, d: sweep(s, d, "lam", [0.1, 0.075, 0.05, 0.025], ["full"])


def q_exp_optimality(spark, sf_dir, n=5000, k=5, starts=100):
    """The full method's objective on a sample of 5,000 tuples against the best of 100 random starts of swap search over all rules; both under the learned relevance and the distance and overlap measures."""
    frame = rel.sample_tuples(relation(spark, sf_dir, "profile"), n, 3)
    space = profile_space(spark, sf_dir, frame=frame)
    sigma, relevance, spread = sigma_from_ratio(1e-4, space.rows()), learned_relevance(spark, sf_dir, space), _shown_diversity(k, 2)
    greedy = mine_topk_diverse(space, k, sigma, 0.75, 1 / 3, relevance, spread, 2).value
    best = swap_search(mine_all_rules(space, sigma, 0.75, 2), k, 1 / 3, _remembered(relevance), spread, starts)[0]
    return spark.createDataFrame([(round(greedy, 6), round(best, 6), round(best - greedy, 6))], "greedy double, swap double, gap double")


def _remembered(relevance):
    known = {}
    return lambda f: known.setdefault(f.rule.rule_id, relevance(f))


QUERIES["q_exp_optimality"] = q_exp_optimality


# Accuracy of the learned relevance
def _by_training(spark, sf_dir, parameter, values):
    """Accuracy of each model by its training, and the F1 of planted errors that the full method's rules find with the model; pairs and violations are counted once for all values."""
    space, truth = counted_space(spark, sf_dir)[0], _truth(spark, sf_dir)
    sigma, training = sigma_from_ratio(1e-3, space.rows()), {v: (v, 0.0) if parameter == "share" else (1.0, v) for v in values}
    lists = {v: run_method(spark, sf_dir, "full", space.again(), 10, sigma, 0.75, 1 / 3, 2, relevance_model(spark, sf_dir, "G2", *training[v]))[0] for v in values}
    space.cells.unpersist()
    shown = _prf(space.frame, lists, truth)
    rows = []
    for v in values:
        rows += [(parameter, v, m, float(a), shown[v]["f1"] if m == "data embeddings" else None) for m, a in accuracies(spark, sf_dir, *training[v])]
    return spark.createDataFrame(rows, "parameter string, value double, model string, accuracy double, f1 double")


QUERIES["q_exp_training_pairs"] = lambda s, d: _by_training(s, d, "share", [0.2, 0.4, 0.6, 0.8, 1.0])
QUERIES["q_exp_label_noise"] = lambda s, d: _by_training(s, d, "noise", [0.0, 0.05, 0.1, 0.15, 0.2])

#: Attributes with planted errors that the known rule, segment -> seg_code, doesn't repair.
WRONG = ("region", "currency")


def _truth(spark, sf_dir):
    return reduce(lambda a, b: a.union(b), (planted_errors(spark, sf_dir, a) for a in WRONG)).distinct()


def _prf(frame, lists, truth):
    """Precision, recall and F1 of each of several lists of rules whose head has planted errors or not; the violations of all are counted together."""
    rules = {f.rule.rule_id: f.rule for found in lists.values() for f in found}
    table, out = ErrorTable.of(_cleaned(frame), list(rules.values()), truth, truth.count()) if rules else None, {}
    for key, found in lists.items():
        if found:
            precision, recall, f1 = table.prf([f.rule.rule_id for f in found])
            out[key] = {"precision": round(precision, 6), "recall": round(recall, 6), "f1": round(f1, 6) if precision + recall else None}
        else:
            out[key] = {"precision": None, "recall": 0.0, "f1": 0.0}
    return out


def _cleaned(frame):
    """The relation after the user's known rule has repaired it: errors are looked for in what is left."""
    return Relations({"profile": clean_with_known_rules(Relations({"profile": frame}), "profile", [SEGMENT_CODE])})


# Errors found
def _errors(spark, sf_dir, methods, ks, eta=0.75, lams=(1 / 3,), max_len=2):
    """Precision, recall, F1, error coverage ratio against all rules of the same lengths, and dissimilarity, by method, k and weight. Violations of all rules are counted once, by cells."""
    frame, truth = relation(spark, sf_dir, "profile").cache(), _truth(spark, sf_dir)
    space = counted_space(spark, sf_dir, frame)[0]
    sigma, planted = sigma_from_ratio(1e-3, space.rows()), truth.count()
    every = mine_all_rules(space, sigma, eta, max_len)
    table = ErrorTable.of(_cleaned(frame), [f.rule for f in every], truth, planted)
    rows = []
    for lam in lams:
        for k in ks:
            for method in methods:
                found, _, _ = run_method(spark, sf_dir, method, space, k, sigma, eta, lam, max_len)
                names = [f.rule.rule_id for f in found]
                shown = (*table.prf(names), table.coverage(names), table.dissimilarity(names))
                rows.append((method, k, float(lam), len(names), *(round(float(x), 6) for x in shown)))
    space.cells.unpersist()
    frame.unpersist()
    return spark.createDataFrame(rows, "method string, k int, lam double, rules int, precision double, recall double, f1 double, ratio double, jd double")


QUERIES["q_exp_errors"] = lambda s, d: _errors(s, d, ["full", "relevance only", "random", "no relevance"], [10])
QUERIES["q_exp_recall_by_k"] = lambda s, d: _errors(s, d, ["full", "relevance only", "random"], [1, 5, 10, 20, 30])
QUERIES["q_exp_error_coverage"] = lambda s, d: _errors(s, d, ["full", "relevance only", "random", "no diversity", "AN", "PN", "AD", "TC"], [5], 0.85)
QUERIES["q_exp_coverage_by_k"] = lambda s, d: _errors(s, d, ["full", "relevance only", "TC"], [1, 5, 10, 15, 20, 30], 0.85)
QUERIES["q_exp_dissimilarity_by_weight"] = lambda s, d: _errors(s, d, ["full"], [10], 0.75, [0.1, 0.075, 0.05, 0.025])


def q_exp_significance(spark, sf_dir, samples=100, share=0.2, max_len=2):
    """Student's t-test of the F1 of the full and the relevance-only method over samples of a fifth of the tuples. Jobs of a sample are small, so several samples are counted at a time; they share nothing but the models."""
    methods, truth = ("full", "relevance only"), _truth(spark, sf_dir).cache()
    relevance_model(spark, sf_dir), subjective(spark, sf_dir)
    rows = relation(spark, sf_dir, "profile").cache()

    def scored(i):
        frame = rows.where(F.pmod(F.xxhash64("tid", F.lit(i)), F.lit(1000)) < int(1000 * share)).cache()
        space, own = counted_space(spark, sf_dir, frame)[0], truth.join(frame.select("tid"), "tid", "left_semi")
        lists = {m: run_method(spark, sf_dir, m, space.again(), 10, sigma_from_ratio(1e-3, space.rows()), 0.75, 1 / 3, max_len)[0] for m in methods}
        shown = _prf(frame, lists, own)
        space.cells.unpersist()
        frame.unpersist()
        return [shown[m]["f1"] or 0.0 for m in methods]

    with ThreadPoolExecutor(AT_ONCE) as pool:
        full, alone = zip(*pool.map(inheritable_thread_target(spark)(scored), range(samples)))
    rows.unpersist()
    truth.unpersist()
    t, p = t_test(full, alone)
    mean = lambda x: round(sum(x) / len(x), 6)
    return spark.createDataFrame([(samples, mean(full), mean(alone), float(t), float(p))], "samples int, full double, relevance_only double, t double, p double")


QUERIES["q_exp_significance"] = q_exp_significance


def q_exp_usefulness(spark, sf_dir, k=5):
    """Planted truth in place of experts, over a task for each consequence: share of a method's rules whose sampled violations, in data that the known rule has cleaned, are real, and share of its pairs of rules that find dissimilar errors (Jaccard distance of at least 0.5)."""
    frame, truth = relation(spark, sf_dir, "profile").cache(), _truth(spark, sf_dir)
    space, rows, lists = counted_space(spark, sf_dir, frame)[0], [], {}
    sigma = sigma_from_ratio(1e-6, space.rows())
    for head in ("region", "currency", "nation", "seg_code", "segment", "dial", "era", "bal_band", "postcode", "est"):
        own = {method: run_method(spark, sf_dir, method, space.again([head]), k, sigma, 0.75, 1 / 3, 2)[0] for method in ("full", "relevance only", "random")}
        if len({f.rule.rule_id for found in own.values() for f in found}) > 1:
            lists |= {(head, method): found for method, found in own.items()}
    space.cells.unpersist()
    rules = {f.rule.rule_id: f.rule for found in lists.values() for f in found}
    table = ErrorTable.of(_cleaned(frame), list(rules.values()), truth, truth.count()) if rules else None
    for (head, method), found in lists.items():
        names = [f.rule.rule_id for f in found]
        pairs = [(a, b) for i, a in enumerate(names) for b in names[:i]]
        far = sum(table.distance(a, b) >= 0.5 for a, b in pairs) / len(pairs) if pairs else 1.0
        rows.append((head, method, len(names), round(sum(table.useful(n) for n in names) / max(1, len(names)), 6), round(table.dissimilarity(names), 6), round(far, 6)))
    frame.unpersist()
    return spark.createDataFrame(rows, "task string, method string, rules int, useful double, jd double, dissimilar double")


QUERIES["q_exp_usefulness"] = q_exp_usefulness
