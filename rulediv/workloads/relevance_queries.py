"""The relevance pipeline over PROFILE: graph, cleaning, labels, training and its comparisons; construction of the predicate space."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import functions as F

from rulediv.functions import relevance as rel
from rulediv.operators import construct
from rulediv.operators.apply import clean_with_known_rules
from rulediv.operators.mine import SupportConfidence, WithModel, mine_topk_diverse, mine_topk_relevance_only, mine_training_rules
from rulediv.plans.evaluate import Relations
from rulediv.sources.planted import relation, relation_sql
from rulediv.workloads.common import CONFIDENCE, PROFILE_ATTRS, PROFILE_HEADS, SEGMENT_CODE, SUPPORT_RATIO, all_measures, profile_space, relations, sigma_from_ratio

QUERIES, ORACLES = {}, {}
PROFILE = f"({relation_sql('profile')})"
GRAPH_ATTRS = ["nation", "region", "segment", "seg_code"]

QUERIES["q_graph_attr_edges"] = lambda s, d: rel.attribute_edges(relation(s, d, "profile"), GRAPH_ATTRS)
ORACLES["q_graph_attr_edges"] = " UNION ALL ".join(f"SELECT concat('t', tid) AS src, '{a}' AS label, concat('{a}=', {a}) AS dst FROM {PROFILE} WHERE {a} IS NOT NULL" for a in GRAPH_ATTRS)
QUERIES["q_graph_pred_edges"] = lambda s, d: rel.predicate_edges(relation(s, d, "profile"), ["nation", "postcode"]).groupBy("label").agg(F.count(F.lit(1)).alias("n"))
ORACLES["q_graph_pred_edges"] = " UNION ALL ".join(f"SELECT '{a}=' AS label, count(*) AS n FROM {PROFILE} x, {PROFILE} y WHERE x.{a} = y.{a} AND x.tid < y.tid" for a in ("nation", "postcode"))
QUERIES["q_clean_majority"] = lambda s, d: clean_with_known_rules(relations(s, d, "profile"), "profile", [SEGMENT_CODE]).select("tid", "seg_code")
ORACLES["q_clean_majority"] = f"SELECT p.tid, m.seg_code FROM {PROFILE} p JOIN (SELECT segment, arg_min(seg_code, (-n, seg_code)) AS seg_code FROM (SELECT segment, seg_code, count(*) AS n FROM {PROFILE} GROUP BY ALL) GROUP BY segment) m USING (segment)"


def error_counts(rels: Relations, rules, measure: str):
    """(rule_id, errors) of rules on one relation, all in one plan: errors of a functional dependency follow from group sizes alone for G1 and G3, and from groups with several values for G2."""
    out = None
    name = rules[0].atoms[0][1]
    frame = rels[name]
    for r in rules:
        keys, head = [p.left.attr for p in r.body], r.head.left.attr
        known = frame.where(" AND ".join(f"{k} IS NOT NULL" for k in keys))
        classes = known.groupBy(*keys, head).agg(F.count(F.lit(1)).alias("n")).withColumn("live", F.when(F.col(head).isNotNull(), F.col("n")).otherwise(0))
        groups = classes.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum(F.col("live") * F.col("live")).alias("same"), F.max("live").alias("top"))
        count = {"G1": F.col("n") * F.col("n") - F.col("same"), "G2": F.when(F.col("same") < F.col("n") * F.col("n"), F.col("n")).otherwise(0), "G3": F.col("n") - F.col("top")}[measure]
        part = groups.agg(F.coalesce(F.sum(count), F.lit(0)).cast("long").alias("errors")).select(F.lit(r.rule_id).alias("rule_id"), "errors")
        out = part if out is None else out.unionByName(part)
    return out


def _some_rules(spark, sf_dir):
    space = profile_space(spark, sf_dir, ("nation", "region", "segment", "seg_code", "currency"), ("region", "seg_code", "currency"))
    return [space.rule((a,), h) for h in space.heads for a in ("nation", "segment", "region") if a != h]


for _m in ("G1", "G2", "G3"):
    QUERIES[f"q_label_pairs_{_m.lower()}"] = lambda s, d, m=_m: error_counts(relations(s, d, "profile"), _some_rules(s, d), m)


def _count_sql(m: str) -> str:
    rows = []
    for h in ("region", "seg_code", "currency"):
        for a in ("nation", "segment", "region"):
            if a != h:
                pairs = f"SELECT x.tid AS t, y.tid AS s FROM {PROFILE} x, {PROFILE} y WHERE x.{a} = y.{a} AND NOT coalesce(x.{h} = y.{h}, false)"
                value = {"G1": f"(SELECT count(*) FROM ({pairs}))", "G2": f"(SELECT count(DISTINCT u) FROM (SELECT unnest([t, s]) AS u FROM ({pairs})))", "G3": f"(SELECT CAST(sum(n) - sum(top) AS BIGINT) FROM (SELECT sum(c) AS n, max(c) AS top FROM (SELECT {a}, {h}, count(*) AS c FROM {PROFILE} GROUP BY ALL) GROUP BY {a}))"}[m]
                rows.append(f"SELECT '{a}->{h}' AS rule_id, CAST({value} AS BIGINT) AS errors")
    return " UNION ALL ".join(rows)


for _m in ("G1", "G2", "G3"):
    ORACLES[f"q_label_pairs_{_m.lower()}"] = _count_sql(_m)


SAMPLE, MOST_RULES, PAIRS, DIMENSIONS = 20_000, 1_000, 1_000, 100


@dataclass
class Training:
    """Rules mined from a sample of the relation, their errors in it after the known rule has cleaned it (a column for each measure), and the embeddings of the sample's graph."""

    rules: list
    found: list
    errors: dict[str, np.ndarray]
    embedding: dict[str, np.ndarray]

    def pairs(self, measure: str = "G2", n: int = PAIRS, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
        return rel.label_pairs(rel.make_pairs(len(self.rules), n, seed), self.errors[measure])

    def preferred(self, n: int = PAIRS, seed: int = 1) -> tuple[np.ndarray, np.ndarray]:
        """Pairs labelled as a user who compares rules directly might: the more certain one, as no person labels here."""
        certain = np.array([round(1e6 * f.conf) * 10**13 + f.supp for f in self.found], dtype=object)
        return rel.label_pairs(rel.make_pairs(len(self.rules), n, seed), certain)

    def text(self) -> dict[str, np.ndarray]:
        return rel.text_embedding(sorted({n for r in self.rules for n in (*rel.predicate_names(r)[0], rel.predicate_names(r)[1])}), DIMENSIONS)


_trained: dict[tuple, object] = {}


def training_set(spark, sf_dir, n_sample: int = SAMPLE, cap: int = MOST_RULES, mode: str = "level") -> Training:
    """Everything that models learn from, made once for a session and its tables. The sample's size, the number of rules, and 2,000 drawn edges a predicate bound what the driver holds."""
    key = (spark.sparkContext.applicationId, sf_dir, n_sample, cap, mode)
    if key not in _trained:
        dirty = rel.sample_tuples(relation(spark, sf_dir, "profile"), n_sample).cache()
        clean = clean_with_known_rules(Relations({"profile": dirty}), "profile", [SEGMENT_CODE]).cache()
        space = profile_space(spark, sf_dir, PROFILE_ATTRS, PROFILE_HEADS, frame=dirty)
        found = mine_training_rules(space, cap, sigma_from_ratio(1e-6, space.rows()), 0.5, 3, mode)
        counted = profile_space(spark, sf_dir, PROFILE_ATTRS, space.heads, frame=clean).errors([(f.body, f.head) for f in found])
        errors = {g: np.array([counted[(f.body, f.head)][i] for f in found]) for i, g in enumerate(("G1", "G2", "G3"))}
        edges = rel.attribute_edges(dirty, list(PROFILE_ATTRS)).union(rel.predicate_edges(dirty, list(PROFILE_ATTRS), cap=2000)).collect()
        both = [(e["src"], f"{e['label'].rstrip('=')}=", e["dst"]) for e in edges]
        rules = [f.rule for f in found]
        _trained[key] = Training(rules, found, errors, rel.completed(rel.train_graph_embedding(sorted(both), DIMENSIONS), rules))
        clean.unpersist()
        dirty.unpersist()
    return _trained[key]


def relevance_model(spark, sf_dir, measure: str = "G2", share: float = 1.0, noise: float = 0.0, seed: int = 0) -> rel.RelevanceModel:
    """The model with the published settings (100 dimensions, 400 epochs, batches of 128, rate 0.001) from a share of the training pairs, some of their labels turned around."""
    key = (spark.sparkContext.applicationId, sf_dir, measure, share, noise, seed)
    if key not in _trained:
        data = training_set(spark, sf_dir)
        pairs, labels = data.pairs(measure)
        cut = int(0.8 * len(pairs) * share)
        _trained[key] = rel.RelevanceModel.fresh(data.embedding, DIMENSIONS, seed).fit(data.rules, pairs[:cut], rel.flip_labels(labels[:cut], noise, seed))
    return _trained[key]


def subjective(spark, sf_dir) -> rel.RelevanceModel:
    """The relevance-only method's own model: embeddings of texts, pairs labelled by direct comparison."""
    key = (spark.sparkContext.applicationId, sf_dir, "subjective")
    if key not in _trained:
        data = training_set(spark, sf_dir)
        pairs, labels = data.preferred()
        cut = int(0.8 * len(pairs))
        _trained[key] = rel.subjective_model(data.rules, pairs[:cut], labels[:cut])
    return _trained[key]


def learned_relevance(spark, sf_dir, space, model=None) -> WithModel:
    """Support, confidence and the learned score, half and half; the model's learned bound maps to 1."""
    return WithModel(SupportConfidence(space.max_support()), (model or relevance_model(spark, sf_dir)).score)


def accuracies(spark, sf_dir, share: float = 1.0, noise: float = 0.0) -> list[tuple[str, float]]:
    """Share of held-out pairs, labelled by G2, that each model orders rightly; training takes a share of the pairs, with noise."""
    data = training_set(spark, sf_dir)
    out = []
    for name, measure in (("data embeddings", "G2"), ("labels by G1", "G1"), ("labels by G3", "G3")):
        pairs, labels = data.pairs(measure)
        cut = int(0.8 * len(pairs))
        out.append((name, rel.pair_accuracy(relevance_model(spark, sf_dir, measure, share, noise), data.rules, pairs[cut:], labels[cut:])))
    pairs, labels = data.pairs("G2")
    cut = int(0.8 * len(pairs))
    some, taught = pairs[: int(cut * share)], rel.flip_labels(labels[: int(cut * share)], noise)
    out.append(("text embeddings", rel.pair_accuracy(rel.RelevanceModel.fresh(data.text(), DIMENSIONS).fit(data.rules, some, taught), data.rules, pairs[cut:], labels[cut:])))
    out.append(("subjective", rel.pair_accuracy(subjective(spark, sf_dir), data.rules, pairs[cut:], labels[cut:])))
    out.append(("text pairs", rel.TextPairModel().fit(data.rules, some, taught).accuracy(data.rules, pairs[cut:], labels[cut:])))
    return out


def q_pair_accuracy(spark, sf_dir):
    """Held-out pair accuracy of the model, of its variants by label measure and by embeddings, and of the models it is compared with."""
    return spark.createDataFrame([(m, float(a)) for m, a in accuracies(spark, sf_dir)], "model string, accuracy double")


def q_relevance_scores(spark, sf_dir):
    """Calibrated scores of the training rules; none above the learned bound."""
    data, model = training_set(spark, sf_dir), relevance_model(spark, sf_dir)
    return spark.createDataFrame([(r.rule_id, int(e), round(model.score(r), 6)) for r, e in zip(data.rules, data.errors["G2"])], "rule_id string, errors long, score double")


def q_training_rules_random(spark, sf_dir):
    """Training rules by random combination of predicates."""
    space = profile_space(spark, sf_dir)
    found = mine_training_rules(space, 50, sigma_from_ratio(1e-6, space.rows()), 0.5, 3, "random", 7)
    return spark.createDataFrame([(f.rule.rule_id, int(f.spset_x), int(f.supp), round(f.conf, 6)) for f in found], "rule_id string, spset_x long, supp long, conf double")


def q_topk_diverse_model(spark, sf_dir, k: int = 10):
    """The full method: support, confidence and the learned model for relevance, all four measures of diversity."""
    space = profile_space(spark, sf_dir)
    sigma = sigma_from_ratio(SUPPORT_RATIO, space.rows())
    return mine_topk_diverse(space, k, sigma, CONFIDENCE, 1 / 3, learned_relevance(spark, sf_dir, space), all_measures(space, k, 3), 2).to_df(spark)


def q_topk_subjective(spark, sf_dir, k: int = 10):
    """The relevance-only method: its own subjective model, one pass with a heap, no diversity."""
    space = profile_space(spark, sf_dir)
    sigma = sigma_from_ratio(SUPPORT_RATIO, space.rows())
    return mine_topk_relevance_only(space, k, sigma, CONFIDENCE, learned_relevance(spark, sf_dir, space, subjective(spark, sf_dir)), 2).to_df(spark)


QUERIES |= {"q_pair_accuracy": q_pair_accuracy, "q_relevance_scores": q_relevance_scores, "q_training_rules_random": q_training_rules_random, "q_topk_diverse_model": q_topk_diverse_model, "q_topk_subjective": q_topk_subjective}

# Space construction
QUERIES["q_categorical_constants"] = lambda s, d: construct.categorical_constants(relation(s, d, "profile"), ["nation", "segment", "region", "era"], 30, 20)
ORACLES["q_categorical_constants"] = " UNION ALL ".join(f"SELECT '{a}' AS attr, {a} AS value, count(*) AS n FROM {PROFILE} WHERE {a} IS NOT NULL GROUP BY {a} HAVING count(*) >= 20" for a in ("nation", "segment", "region", "era"))
QUERIES["q_tree_thresholds"] = lambda s, d: construct.tree_thresholds(relation(s, d, "parts"), "psize", "band", 3)
QUERIES["q_value_overlap_pairs"] = lambda s, d: construct.value_overlap(relations(s, d, "profile", "nation", "region"), {"profile": ["nation", "region", "segment"], "nation": ["n_name"], "region": ["r_name"]}, 0.5)
_cols = [("profile", "nation", PROFILE), ("profile", "region", PROFILE), ("profile", "segment", PROFILE), ("nation", "n_name", "nation"), ("region", "r_name", "region")]
ORACLES["q_value_overlap_pairs"] = "WITH v AS (" + " UNION ALL ".join(f"SELECT DISTINCT '{r}.{a}' AS attr, {a} AS value FROM {src}" for r, a, src in _cols) + """), n AS (SELECT attr, count(*) AS n FROM v GROUP BY attr)
SELECT a, b, round(c / (x.n + y.n - c)::DOUBLE, 6) AS overlap FROM (SELECT l.attr AS a, r.attr AS b, count(*) AS c FROM v l JOIN v r ON l.value = r.value AND l.attr < r.attr GROUP BY ALL) JOIN n x ON x.attr = a JOIN n y ON y.attr = b WHERE c / (x.n + y.n - c)::DOUBLE >= 0.5"""
QUERIES["q_glasso_select"] = lambda s, d: construct.select_predicates(relation(s, d, "profile"), list(PROFILE_ATTRS), ["region"], 0.02)
