"""Support, confidence, errors and diversity measures of single rules and small sets."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from rulediv.functions import errors
from rulediv.functions.diversity import ApproximateNonOverlap, MaxMinDistance, NonOverlap
from rulediv.functions.metrics import error_coverage_ratio, error_dissimilarity, error_prf, violations_of
from rulediv.operators.coverage import CountedGain, covered_pairs, exact_gain, sampled_gain
from rulediv.plans import evaluate, naive_sql
from rulediv.plans.rules import cfd, fd, parse
from rulediv.sources.planted import relation, relation_sql
from rulediv.workloads.common import CONFIDENCE, NAME_MATCH, NATION_REGION, PROFILE_ATTRS, SEGMENT_CODE, THREE, TIDS, one_row, profile_space, relations

QUERIES, ORACLES = {}, {}
PROFILE = f"({relation_sql('profile')})"

RULES = {
    "q_support_fd": [NATION_REGION, SEGMENT_CODE, fd("profile", ["ucode"], "cid")],
    "q_confidence_fd": [fd("profile", ["region"], "currency"), fd("profile", ["est"], "era"), fd("profile", ["postcode"], "region")],
    "q_support_unary_square": [parse("profile(t): t.segment = 'BUILDING' -> t.seg_code = 'BUI'"), parse("profile(t): t.est <= 1997 -> t.era = 'old'"), parse("parts(t): t.psize <= 10 -> t.band = 'XS'")],
    "q_support_const_cfd": [cfd("profile", ["nation"], "region", {"segment": "BUILDING"}), parse("profile(t), profile(s): t.ucode = s.ucode & t.est > 1998 & s.est > 1998 -> t.cid = s.cid")],
    "q_support_neq": [parse("profile(t), profile(s): t.nation = s.nation & t.ucode <> s.ucode -> t.era = s.era"), parse("profile(t), profile(s): t.region = s.region & t.dial = s.dial -> t.currency <> s.segment")],
    "q_support_lt_in_block": [parse("parts(t), parts(s): t.brand = s.brand -> t.psize <= s.psize"), parse("parts(t), parts(s): t.brand = s.brand & t.psize < s.psize -> t.band <> s.band")],
    "q_support_lt_global": [parse("spend(t), spend(s): t.n_orders < s.n_orders -> t.spend_m <= s.spend_m")],
    "q_support_cross_relation": [parse("profile(t), nation(s): t.nation = s.n_name -> t.dial >= s.n_nationkey")],
    "q_support_collective4": [parse("profile(t), profile(s), nation(u), nation(v): t.nation = u.n_name & s.nation = v.n_name & u.n_regionkey = v.n_regionkey -> t.region = s.region")],
    "q_support_collective6": [parse("profile(t), profile(s), nation(u), nation(v), region(x), region(y): t.nation = u.n_name & s.nation = v.n_name & u.n_regionkey = x.r_regionkey & v.n_regionkey = y.r_regionkey & x.r_name = y.r_name & t.segment = s.segment -> t.region = s.region")],
    "q_unary_head_existential": [parse("profile(t), profile(s): t.nation = s.nation & s.region = 'EUROPE' -> t.region = 'EUROPE'"), parse("profile(t), profile(s): t.nation = s.nation & s.region = 'ASIA' -> t.region = 'ASIA'")],
    "q_null_semantics": [parse("profile(t), profile(s): t.nation = s.nation -> t.ucode <> s.ucode"), parse("profile(t), profile(s): t.segment = s.segment & t.nation = s.nation -> t.era = s.era")],
    "q_same_tuple_predicate": [parse("profile(t): t.dial <= t.postcode -> t.bal_band <= t.est")],
}


def _stats(rules, distinct=False):
    def run(spark, sf_dir):
        rels = relations(spark, sf_dir, *sorted({n for r in rules for _, n in r.atoms}))
        return reduce(lambda a, b: a.unionByName(b), (evaluate.stats(rels, r, distinct) for r in rules))

    return run


def _naive(rules, distinct=False):
    rows = " UNION ALL ".join(naive_sql.stats(r, distinct, TIDS) for r in rules)
    return f"SELECT rule_id, CAST(spset_x AS BIGINT) AS spset_x, CAST(spset_rule AS BIGINT) AS spset_rule, CAST(supp AS BIGINT) AS supp, conf FROM ({rows})"


for _name, _rules in RULES.items():
    QUERIES[_name], ORACLES[_name] = _stats(_rules), _naive(_rules)
QUERIES["q_pair_mode_distinct"], ORACLES["q_pair_mode_distinct"] = _stats([NATION_REGION, fd("profile", ["ucode"], "cid")], True), _naive([NATION_REGION, fd("profile", ["ucode"], "cid")], True)

# Model predicates: tables of pairs from blocking and a similarity.
_NAMES = parse("profile(t), profile(s): name_match(t.cname, s.cname) & t.segment = s.segment -> t.cid = s.cid")
_VECTORS = parse("embeddings(t), embeddings(s): close_vectors(t.embedding, s.embedding) -> t.label = s.label")
_TEXTS = parse("docfact(t), docfact(s): same_start(t.prefix, s.prefix) -> t.lang = s.lang")


def _name_pairs(spark, sf_dir):
    p = relation(spark, sf_dir, "profile").select("tid", F.lower("cname").alias("folded"))
    return p.withColumnRenamed("tid", "tid_t").join(p.withColumnRenamed("tid", "tid_s"), "folded").select("tid_t", "tid_s")


def _vector_pairs(spark, sf_dir, least=0.3):
    """Pairs with cosine of at least `least`. All pairs of vectors are compared, at every size."""
    from rulediv.operators.blocking import cosine_pairs

    return cosine_pairs(relation(spark, sf_dir, "embeddings"), "vec_id", "embedding", least)


def _prefix_pairs(spark, sf_dir):
    d = relation(spark, sf_dir, "docfact").select("tid", "prefix")
    return d.withColumnRenamed("tid", "tid_t").join(d.withColumnRenamed("tid", "tid_s"), "prefix").where("tid_t <> tid_s").select("tid_t", "tid_s")


def _model_query(rule, name, pairs, *names):
    def run(spark, sf_dir):
        rels = relations(spark, sf_dir, *names, models={name: pairs(spark, sf_dir)})
        return evaluate.stats(rels, rule)

    return run


def _model_oracle(rule, name, sql):
    return f"SELECT rule_id, CAST(spset_x AS BIGINT) AS spset_x, CAST(spset_rule AS BIGINT) AS spset_rule, CAST(supp AS BIGINT) AS supp, conf FROM ({naive_sql.stats(rule, False, TIDS, {name: sql})})"


QUERIES["q_model_name_match"] = _model_query(_NAMES, "name_match", _name_pairs, "profile")
ORACLES["q_model_name_match"] = _model_oracle(_NAMES, "name_match", f"SELECT a.tid AS tid_t, b.tid AS tid_s FROM {PROFILE} a, {PROFILE} b WHERE lower(a.cname) = lower(b.cname)")
QUERIES["q_model_text_prefix"] = _model_query(_TEXTS, "same_start", _prefix_pairs, "docfact")
ORACLES["q_model_text_prefix"] = _model_oracle(_TEXTS, "same_start", f"SELECT a.tid AS tid_t, b.tid AS tid_s FROM ({relation_sql('docfact')}) a, ({relation_sql('docfact')}) b WHERE a.prefix = b.prefix AND a.tid <> b.tid")
QUERIES["q_model_cosine"] = _model_query(_VECTORS, "close_vectors", _vector_pairs, "embeddings")
ORACLES["q_model_cosine"] = _model_oracle(_VECTORS, "close_vectors", "SELECT a.vec_id AS tid_t, b.vec_id AS tid_s FROM embeddings a, embeddings b WHERE a.vec_id <> b.vec_id AND list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) >= 0.3")


def q_rule_stats_batch(spark, sf_dir):
    """All rules with one or two equalities in one batched evaluation."""
    space = profile_space(spark, sf_dir)
    nodes = [(b, h) for h in space.heads for n in (1, 2) for b in _bodies(n, h)]
    counts = space.evaluate(nodes)
    rows = [("+".join(sorted(b)) + "->" + h, int(x), int(n)) for (b, h), (x, n) in counts.items()]
    return spark.createDataFrame(rows, "rule_id string, spset_x long, spset_rule long")


def _bodies(n, head):
    from itertools import combinations

    return combinations([a for a in PROFILE_ATTRS if a != head], n)


def batch_sql(max_len: int = 2, heads=None) -> str:
    """Every equality rule's counts by grouping, rule by rule: rule_id, head, len, mask, spset_x, spset_rule."""
    from rulediv.workloads.common import PROFILE_HEADS

    def pairs(attrs):
        known = " AND ".join(f"{a} IS NOT NULL" for a in attrs)
        return f"(SELECT coalesce(sum(n * n), 0) FROM (SELECT count(*) AS n FROM p WHERE {known} GROUP BY {', '.join(attrs)}))"

    rows = []
    for h in heads or PROFILE_HEADS:
        for n in range(1, max_len + 1):
            for b in _bodies(n, h):
                mask = sum(1 << PROFILE_ATTRS.index(a) for a in b)
                rows.append(f"SELECT '{'+'.join(sorted(b))}->{h}' AS rule_id, '{h}' AS head, {n} AS len, {mask} AS body, {1 << PROFILE_ATTRS.index(h)} AS head_bit, {pairs(b)} AS spset_x, {pairs((*b, h))} AS spset_rule")
    return f"WITH p AS MATERIALIZED ({relation_sql('profile')}) " + " UNION ALL ".join(rows)


QUERIES["q_rule_stats_batch"] = q_rule_stats_batch
ORACLES["q_rule_stats_batch"] = f"SELECT rule_id, CAST(spset_x AS BIGINT) AS spset_x, CAST(spset_rule AS BIGINT) AS spset_rule FROM ({batch_sql()})"

# A model as the head explains its predictions; which rules hold; support of predicates alone
_HEAD = parse("profile(t), profile(s): t.ucode = s.ucode & t.segment = s.segment -> alike(t.cname, s.cname)", "explains")
QUERIES["q_model_head"] = lambda s, d: evaluate.stats(relations(s, d, "profile", models=_name_models(s, d)), _HEAD)
ORACLES["q_model_head"] = f"SELECT rule_id, CAST(spset_x AS BIGINT) AS spset_x, CAST(spset_rule AS BIGINT) AS spset_rule, CAST(supp AS BIGINT) AS supp, conf FROM ({naive_sql.stats(_HEAD, False, TIDS, {'alike': NAME_MATCH.format(profile=PROFILE)})})"
_HOLDS = [parse("profile(t), profile(s): t.nation = s.nation -> t.dial = s.dial", "dial"), NATION_REGION]
QUERIES["q_holds"] = lambda s, d: s.createDataFrame([(r.rule_id, errors.rule_holds(relations(s, d, "profile"), r)) for r in _HOLDS], "rule_id string, holds boolean")
ORACLES["q_holds"] = " UNION ALL ".join(f"SELECT '{r.rule_id}' AS rule_id, count(*) = 0 AS holds FROM ({naive_sql.satisfying(r, 'violations', False, TIDS)})" for r in _HOLDS)


def _name_models(spark, sf_dir):
    p = relation(spark, sf_dir, "profile").select("tid", F.lower("cname").alias("k"))
    return {"alike": p.select(F.col("tid").alias("tid_t"), "k").join(p.select(F.col("tid").alias("tid_s"), "k"), "k").select("tid_t", "tid_s")}


def q_predicate_support(spark, sf_dir):
    """Pairs that satisfy each predicate of a space by itself."""
    from rulediv.operators.space import RuleSpace, comparison, constant, equality

    choices = [equality("nation"), equality("era"), comparison("est", "<="), comparison("est", ">"), comparison("segment", "<>"), constant("est", ">", 1995), constant("segment", "=", "BUILDING", "s")]
    space = RuleSpace("profile", relation(spark, sf_dir, "profile"), choices, ["nation"])
    nodes = {c.name: ((), c.name) for c in choices}
    counts = space.evaluate([(b, h) for b, h in nodes.values() if not space.unary_head(h)] + [((c.name,), "nation") for c in choices if c.unary])
    rows = [(c.name, int(counts[((c.name,), "nation")][0] if c.unary else counts[nodes[c.name]][1])) for c in choices]
    return spark.createDataFrame(rows, "predicate string, pairs long")


QUERIES["q_predicate_support"] = q_predicate_support
_SINGLE = {"nation": "a.nation = b.nation", "era": "a.era = b.era", "est<=": "a.est <= b.est", "est>": "a.est > b.est", "segment<>": "a.segment <> b.segment", "est>1995": "a.est > 1995 AND b.est > 1995", "segment=BUILDING@s": "b.segment = 'BUILDING'"}
ORACLES["q_predicate_support"] = " UNION ALL ".join(f"SELECT '{n}' AS predicate, count(*) AS pairs FROM {PROFILE} a, {PROFILE} b WHERE {c}" for n, c in _SINGLE.items())

# Errors
_POST = parse("profile(t), profile(s): t.postcode = s.postcode -> t.region = s.region")
_UNARY = parse("profile(t): t.segment = 'MACHINERY' -> t.seg_code = 'MAC'")
_vio = lambda r: naive_sql.satisfying(r, "violations", False, TIDS)

QUERIES["q_violations"] = lambda s, d: errors.violations(relations(s, d, "profile"), NATION_REGION).select("tid_t", "tid_s")
ORACLES["q_violations"] = _vio(NATION_REGION)
QUERIES["q_g1"] = lambda s, d: reduce(lambda a, b: a.unionByName(b), (errors.g1(relations(s, d, "profile"), r) for r in THREE))
ORACLES["q_g1"] = " UNION ALL ".join(f"SELECT '{r.rule_id}' AS rule_id, count(*) AS g1 FROM ({_vio(r)})" for r in THREE)
QUERIES["q_g2"] = lambda s, d: reduce(lambda a, b: a.unionByName(b), (errors.g2(relations(s, d, "profile"), r) for r in THREE))
ORACLES["q_g2"] = " UNION ALL ".join(f"SELECT '{r.rule_id}' AS rule_id, count(DISTINCT t) AS g2 FROM (SELECT unnest([tid_t, tid_s]) AS t FROM ({_vio(r)}))" for r in THREE)
QUERIES["q_g3_fd"] = lambda s, d: reduce(lambda a, b: a.unionByName(b), (errors.g3_fd(relations(s, d, "profile"), r) for r in (NATION_REGION, SEGMENT_CODE)))
ORACLES["q_g3_fd"] = " UNION ALL ".join(
    f"SELECT '{r.rule_id}' AS rule_id, CAST((SELECT count(*) FROM {PROFILE}) - sum(m) AS BIGINT) AS g3 FROM (SELECT {r.body[0].left.attr}, max(n) AS m FROM (SELECT {r.body[0].left.attr}, {r.head.left.attr}, count(*) AS n FROM {PROFILE} GROUP BY ALL) GROUP BY ALL)" for r in (NATION_REGION, SEGMENT_CODE)
)
QUERIES["q_g3_unary"] = lambda s, d: errors.g3_unary(relations(s, d, "profile"), _UNARY)
ORACLES["q_g3_unary"] = f"SELECT '{_UNARY.rule_id.replace(chr(39), chr(39) * 2)}' AS rule_id, count(*) AS g3 FROM ({_vio(_UNARY)})"
QUERIES["q_g3_cover"] = lambda s, d: errors.g3_cover(relations(s, d, "profile"), _POST, checkpointing(s))
QUERIES["q_rule_compare"] = lambda s, d: one_row(s, g1=errors.compare_rules(relations(s, d, "profile"), NATION_REGION, SEGMENT_CODE, "G1"), g2=errors.compare_rules(relations(s, d, "profile"), NATION_REGION, SEGMENT_CODE, "G2"))
ORACLES["q_rule_compare"] = f"SELECT CAST(sign((SELECT count(*) FROM ({_vio(SEGMENT_CODE)})) - (SELECT count(*) FROM ({_vio(NATION_REGION)}))) AS BIGINT) AS g1, CAST(sign((SELECT count(DISTINCT t) FROM (SELECT unnest([tid_t, tid_s]) AS t FROM ({_vio(SEGMENT_CODE)}))) - (SELECT count(DISTINCT t) FROM (SELECT unnest([tid_t, tid_s]) AS t FROM ({_vio(NATION_REGION)})))) AS BIGINT) AS g2"


def checkpointing(spark):
    """df.checkpoint() to the shared folder, spark.checkpoint.dir; to one of our own where none is set and all runs on one machine."""
    if spark.sparkContext.getCheckpointDir() is None:
        shared = spark.sparkContext.getConf().get("spark.checkpoint.dir")
        if shared:
            spark.sparkContext.setCheckpointDir(shared)
            return lambda df: df.checkpoint()
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        import tempfile

        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rulediv-"))
    return lambda df: df.checkpoint()


# Diversity over the three rules, in their order


def _cover_sql(element: str) -> str:
    rows = [(i, e) for i, r in enumerate(THREE) for e in sorted(r.attribute_cover if element == "attr" else r.predicate_cover)]
    quoted = [(i, e.replace("'", "''")) for i, e in rows]
    return "(VALUES " + ", ".join(f"({i}, '{e}')" for i, e in quoted) + ") u(rule, element)"


#: Dependencies of which those are measured that PROFILE bears out.
CANDIDATES = [(b, h) for h in ("region", "seg_code", "currency") for b in ("nation", "segment", "era")]


def borne_out(spark, sf_dir):
    """The candidate rules that have at least the least confidence on PROFILE."""
    space = profile_space(spark, sf_dir, tuple(dict.fromkeys(a for c in CANDIDATES for a in c)), tuple(dict.fromkeys(h for _, h in CANDIDATES)))
    counts = space.evaluate([((b,), h) for b, h in CANDIDATES])
    found = [space.rule((b,), h) for b, h in CANDIDATES if counts[((b,), h)][0] and counts[((b,), h)][1] / counts[((b,), h)][0] >= CONFIDENCE]
    space.cells.unpersist()
    return found


def _borne_out_sql(element: str, query: str) -> str:
    """A query over v (rule), the candidates that are borne out, and u (rule, element), their covers."""
    pairs = lambda *attrs: f"(SELECT sum(n * n) FROM (SELECT count(*) AS n FROM p WHERE {' AND '.join(f'{a} IS NOT NULL' for a in attrs)} GROUP BY {', '.join(attrs)}))"
    valid = " UNION ALL ".join(f"SELECT {i} AS rule WHERE {pairs(b, h)}::DOUBLE / {pairs(b)} >= {CONFIDENCE}" for i, (b, h) in enumerate(CANDIDATES))
    rules = [fd("profile", [b], h) for b, h in CANDIDATES]
    covers = ", ".join(f"({i}, '{e}')" for i, r in enumerate(rules) for e in sorted(r.attribute_cover if element == "attr" else r.predicate_cover))
    return f"WITH p AS MATERIALIZED ({relation_sql('profile')}), v AS MATERIALIZED ({valid}), u AS MATERIALIZED (SELECT * FROM (VALUES {covers}) c(rule, element) JOIN v USING (rule)) {query}"


for _kind in ("attr", "pred"):
    QUERIES[f"q_{_kind}_nonoverlap"] = lambda s, d, k=_kind: one_row(s, value=float(NonOverlap(k).value(borne_out(s, d))))
    ORACLES[f"q_{_kind}_nonoverlap"] = _borne_out_sql(_kind, "SELECT CAST(-(count(*) - count(DISTINCT element)) AS DOUBLE) AS value FROM u")
QUERIES["q_maxmin_jaccard"] = lambda s, d: one_row(s, value=round(MaxMinDistance("attr").value(borne_out(s, d)), 6))
ORACLES["q_maxmin_jaccard"] = _borne_out_sql("attr", "SELECT round(coalesce(min(1 - n_both / total), 1.0), 6) AS value FROM (SELECT (SELECT count(*) FROM (SELECT element FROM u WHERE rule = a.rule INTERSECT SELECT element FROM u WHERE rule = b.rule))::DOUBLE AS n_both, (SELECT count(DISTINCT element) FROM u WHERE rule IN (a.rule, b.rule)) AS total FROM v a, v b WHERE a.rule < b.rule)")
QUERIES["q_maxmin_edit"] = lambda s, d: one_row(s, value=float(MaxMinDistance("attr", "edit", len(PROFILE_ATTRS), scaled=False).value(borne_out(s, d))))
ORACLES["q_maxmin_edit"] = _borne_out_sql("attr", f"SELECT CAST(coalesce(min(n), {len(PROFILE_ATTRS)}) AS DOUBLE) AS value FROM (SELECT (SELECT count(*) FROM (SELECT element FROM u WHERE rule IN (a.rule, b.rule) GROUP BY element HAVING count(*) = 1)) AS n FROM v a, v b WHERE a.rule < b.rule)")


def attr_correlation(spark, sf_dir, attrs=("nation", "region", "segment", "seg_code", "currency", "est")):
    """Cramer's V of every pair of attributes, from contingency counts made in one pass."""
    from itertools import combinations

    frame = relation(spark, sf_dir, "profile").select(*(F.col(a).cast("string") for a in attrs))
    pairs = F.explode(F.array(*(F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(a).alias("x"), F.col(b).alias("y")) for a, b in combinations(attrs, 2))))
    cells = frame.select(pairs.alias("p")).select("p.*").groupBy("a", "b", "x", "y").agg(F.count(F.lit(1)).alias("o"))
    row, col = cells.groupBy("a", "b", "x").agg(F.sum("o").alias("r")), cells.groupBy("a", "b", "y").agg(F.sum("o").alias("c"))
    # chi^2 / n = sum of o^2 / (r c), less 1
    joined = cells.join(row, ["a", "b", "x"]).join(col, ["a", "b", "y"])
    phi = joined.groupBy("a", "b").agg((F.sum(F.col("o") * F.col("o") / (F.col("r") * F.col("c"))) - 1).alias("phi"))
    size = row.groupBy("a", "b").agg(F.count(F.lit(1)).alias("nx")).join(col.groupBy("a", "b").agg(F.count(F.lit(1)).alias("ny")), ["a", "b"])
    return phi.join(size, ["a", "b"]).select("a", "b", F.round(F.sqrt(F.greatest(F.col("phi"), F.lit(0.0)) / F.greatest(F.least("nx", "ny") - 1, F.lit(1))), 6).alias("v"))


QUERIES["q_attr_corr"] = attr_correlation


def _corr_sql(a, b):
    p = f"(SELECT CAST({a} AS VARCHAR) AS x, CAST({b} AS VARCHAR) AS y FROM {PROFILE})"
    return f"SELECT '{a}' AS a, '{b}' AS b, round(sqrt(greatest((SELECT sum(o * o / (r * c)::DOUBLE) - 1 FROM (SELECT x, y, count(*) AS o FROM {p} GROUP BY ALL) JOIN (SELECT x, count(*) AS r FROM {p} GROUP BY ALL) USING (x) JOIN (SELECT y, count(*) AS c FROM {p} GROUP BY ALL) USING (y)), 0) / greatest(least((SELECT count(DISTINCT x) FROM {p}), (SELECT count(DISTINCT y) FROM {p})) - 1, 1)), 6) AS v"


from itertools import combinations as _pairs_of  # noqa: E402

ORACLES["q_attr_corr"] = " UNION ALL ".join(_corr_sql(a, b) for a, b in _pairs_of(("nation", "region", "segment", "seg_code", "currency", "est"), 2))


def q_approx_nonoverlap(spark, sf_dir):
    known = {(f"profile.{r.a}", f"profile.{r.b}"): r.v for r in attr_correlation(spark, sf_dir).collect()}
    return one_row(spark, value=round(ApproximateNonOverlap(known).value(THREE), 5))


QUERIES["q_approx_nonoverlap"] = q_approx_nonoverlap
_corr_all = f"({ORACLES['q_attr_corr']})"
ORACLES["q_approx_nonoverlap"] = f"""WITH u AS (SELECT rule, replace(element, 'profile.', '') AS e FROM {_cover_sql('attr')}), first_use AS (SELECT e, min(rule) AS rule FROM u GROUP BY e),
c AS (SELECT a, b, v FROM {_corr_all} UNION ALL SELECT b, a, v FROM {_corr_all})
SELECT round(-sum(CASE WHEN f.e = u.e THEN 1.0 ELSE coalesce(v, 0) END), 5) AS value FROM u JOIN first_use f ON f.rule < u.rule LEFT JOIN c ON c.a = f.e AND c.b = u.e"""

_sup = lambda r: naive_sql.satisfying(r, "rule", False, TIDS)
QUERIES["q_tuple_coverage"] = lambda s, d: covered_pairs(relations(s, d, "profile"), [NATION_REGION, SEGMENT_CODE]).agg(F.count(F.lit(1)).alias("covered"))
ORACLES["q_tuple_coverage"] = f"SELECT count(*) AS covered FROM ({_sup(NATION_REGION)} UNION {_sup(SEGMENT_CODE)})"


def q_coverage_gain(spark, sf_dir):
    """The gain of nation -> currency over the two others: from pairs and from counts."""
    space = profile_space(spark, sf_dir)
    rules = [space.rule(b, h) for b, h in ((("nation",), "region"), (("segment",), "seg_code"), (("nation",), "currency"))]
    counted = CountedGain(space)(rules[2], rules[:2])
    return one_row(spark, from_pairs=exact_gain(relations(spark, sf_dir, "profile"), rules[2], rules[:2]), from_counts=int(counted))


QUERIES["q_coverage_gain"] = q_coverage_gain
_gain = f"(SELECT count(*) FROM ({_sup(THREE[1])} EXCEPT ({_sup(NATION_REGION)} UNION {_sup(SEGMENT_CODE)})))"
ORACLES["q_coverage_gain"] = f"SELECT {_gain} AS from_pairs, {_gain} AS from_counts"


def q_coverage_mc(spark, sf_dir):
    """The same gain from 2,000 sampled pairs, with its standard error."""
    space = profile_space(spark, sf_dir)
    rules = [space.rule(b, h) for b, h in ((("nation",), "region"), (("segment",), "seg_code"), (("nation",), "currency"))]
    value, error = sampled_gain(space, rules[2], rules[:2], 2000, 7)
    return one_row(spark, estimate=float(value), error=float(error))


QUERIES["q_coverage_mc"] = q_coverage_mc

# Metrics
QUERIES["q_ecratio"] = lambda s, d: error_coverage_ratio(violations_of(relations(s, d, "profile"), THREE), [NATION_REGION.rule_id])
ORACLES["q_ecratio"] = f"SELECT round((SELECT count(*) FROM ({_vio(THREE[0])}))::DOUBLE / (SELECT count(*) FROM ({' UNION '.join(_vio(r) for r in THREE)})), 6) AS ratio"
QUERIES["q_jd"] = lambda s, d: error_dissimilarity(violations_of(relations(s, d, "profile"), THREE), 3)
ORACLES["q_jd"] = "SELECT round(avg(x), 6) AS jd FROM (" + " UNION ALL ".join(f"SELECT 1 - (SELECT count(*) FROM (({_vio(a)}) INTERSECT ({_vio(b)})))::DOUBLE / (SELECT count(*) FROM (({_vio(a)}) UNION ({_vio(b)}))) AS x" for a in THREE for b in THREE if a is not b) + ")"


def planted_errors(spark, sf_dir, attr="region"):
    """tids whose value of an attribute was made wrong: it differs from the true one that nation implies."""
    p = relation(spark, sf_dir, "profile")
    n = relation(spark, sf_dir, "nation").join(relation(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    true = {"region": F.col("r_name"), "currency": F.concat(F.lit("C"), F.col("n_regionkey").cast("string"))}[attr]
    return p.join(n, F.col("nation") == F.col("n_name")).where(F.col(attr) != true).select("tid")


QUERIES["q_error_prf"] = lambda s, d: error_prf(violations_of(relations(s, d, "profile"), [NATION_REGION], planted_errors(s, d)), planted_errors(s, d).distinct().count())
_truth = f"(SELECT p.tid FROM {PROFILE} p JOIN nation ON p.nation = n_name JOIN region ON n_regionkey = r_regionkey WHERE p.region <> r_name)"
ORACLES["q_error_prf"] = f"""WITH v AS ({_vio(NATION_REGION)}), t AS {_truth}, h AS (SELECT count(*) AS n FROM (SELECT tid_t FROM v UNION SELECT tid_s FROM v) x WHERE tid_t IN (SELECT tid FROM t)),
m AS (SELECT (SELECT avg(CASE WHEN tid_t IN (SELECT tid FROM t) OR tid_s IN (SELECT tid FROM t) THEN 1.0 ELSE 0.0 END) FROM v)::DOUBLE AS p, (SELECT n FROM h)::DOUBLE / (SELECT count(*) FROM t) AS r)
SELECT round(p, 6) AS precision, round(r, 6) AS recall, round(2 * p * r / (p + r), 6) AS f1 FROM m"""
