"""What rules are for: detecting and explaining errors, resolving entities, repairing values, predicting classes, and the same under appended data."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.functions.errors import violations
from rulediv.functions.metrics import by_cells, cell_relations
from rulediv.plans.evaluate import Relations, satisfying
from rulediv.plans.rules import Rule


def detect(rels: Relations, rules: list[Rule]) -> DataFrame:
    """rule_id, tid_t, tid_s (null for unary heads) of all violations of a set of rules."""
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), (violations(rels, r) for r in rules))


def detect_cells(rels: Relations, rules: list[Rule]) -> DataFrame:
    """As `detect`, of rules that go by cells: a row stands for all pairs of tuples of two cells, with ids as `cell_relations` has them."""
    if not by_cells(rules):
        raise ValueError("cells are of rules over one relation, without models or ids")
    return detect(cell_relations(rels, rules), rules)


def summed(found: DataFrame, *by: str) -> DataFrame:
    """n and sum_t of cells' violations: how many pairs of tuples they are, and the sum of their first ids; null as of no rows where there is none."""
    wide = lambda c: c.cast("decimal(38,0)")
    others = wide(F.col("tid_s.n"))
    return found.groupBy(*by).agg(F.sum(wide(wide(F.col("tid_t.n")) * others)).cast("long").alias("n"), F.sum(wide(F.col("tid_t.sum") * others)).cast("long").alias("sum_t"))


def common_violations(found: DataFrame, a: str, b: str) -> DataFrame:
    """(tid_t, tid_s) of violations of both rules, of those of `detect`."""
    return _of(found, a).intersect(_of(found, b))


def own_violations(found: DataFrame, a: str, b: str) -> DataFrame:
    """Violations of one rule that the other lacks."""
    return _of(found, a).exceptAll(_of(found, b))


def all_violations(found: DataFrame) -> DataFrame:
    """Distinct violations of any rule."""
    return found.select("tid_t", "tid_s").distinct()


def _of(found: DataFrame, rule_id: str) -> DataFrame:
    return found.where(F.col("rule_id") == rule_id).select("tid_t", "tid_s")


def explain(rels: Relations, r: Rule, found: DataFrame) -> DataFrame:
    """Violations of one rule with the head's attribute on both sides."""
    attr = r.head.left.attr
    frame = rels[r.relations[r.pivots[0]]]
    side = lambda c, name: frame.select(F.col("tid").alias(c), F.col(attr).cast("string").alias(name))
    return found.where(F.col("rule_id") == r.rule_id).join(side("tid_t", "value_t"), "tid_t").join(side("tid_s", "value_s"), "tid_s").select("rule_id", "tid_t", "tid_s", "value_t", "value_s")


def resolve_entities(rels: Relations, rules: list[Rule], checkpoint=None) -> DataFrame:
    """(tid, entity) of tuples that rules with an identity head equate, closed transitively; the entity is the least tid.

    Only links to a key's least member are needed where a rule is made of equalities: they connect the same tuples as all pairs do."""
    keep = checkpoint or (lambda df: df.checkpoint())
    links = None
    for r in rules:
        frame = rels[r.relations[r.pivots[0]]]
        equalities = [p for p in r.body if p.op == "=" and not p.unary]
        if len(r.atoms) == 2 and len(equalities) == len(r.body) and all(p.left.attr == p.right.attr for p in equalities):
            keys = [p.left.attr for p in equalities]
            known = frame.where(" AND ".join(f"{k} IS NOT NULL" for k in keys))
            least = known.groupBy(*keys).agg(F.min("tid").alias("b"))
            part = known.select(F.col("tid").alias("a"), *keys).join(least, keys).where("a <> b").select("a", "b")
        else:
            part = satisfying(rels, r, "body").where("tid_t <> tid_s").select(F.col("tid_t").alias("a"), F.col("tid_s").alias("b"))
        links = part if links is None else links.unionByName(part)
    edges = keep(links.union(links.select("b", "a")).distinct())
    labels = keep(edges.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("label")))
    while True:
        heard = edges.join(labels.withColumnRenamed("a", "b"), "b").groupBy("a").agg(F.min("label").alias("heard"))
        told = keep(labels.join(heard, "a").select("a", "label", F.least("label", "heard").alias("new")))
        if told.where("new <> label").isEmpty():
            return told.select(F.col("a").alias("tid"), F.col("new").alias("entity"))
        labels = told.select("a", F.col("new").alias("label"))


def suggest_repairs(rels: Relations, r: Rule) -> DataFrame:
    """(tid, attr, value, suggested): tuples whose head value differs from the most frequent one of their group; ties go to the least value."""
    frame = rels[r.relations[r.pivots[0]]]
    keys, head = [p.left.attr for p in r.body], r.head.left.attr
    known = frame.where(" AND ".join(f"{k} IS NOT NULL" for k in keys))
    counted = known.where(F.col(head).isNotNull()).groupBy(*keys, head).agg(F.count(F.lit(1)).alias("n"))
    # The greatest count, then the least value, in one combinable aggregate.
    best = counted.groupBy(*keys).agg(F.min(F.struct((-F.col("n")).alias("n"), F.col(head).cast("string").alias("v"))).alias("best")).select(*keys, F.col("best.v").alias("suggested"))
    return known.join(best, keys).where(~F.col(head).cast("string").eqNullSafe(F.col("suggested"))).select("tid", F.lit(head).alias("attr"), F.col(head).cast("string").alias("value"), "suggested")


def clean_with_known_rules(rels: Relations, relation: str, rules: list[Rule]) -> DataFrame:
    """The relation with the suggested values of each rule in turn put in place."""
    frame = rels[relation]
    for r in rules:
        fixes = suggest_repairs(Relations({**rels.frames, relation: frame}, rels.models), r).select("tid", "suggested")
        head = r.head.left.attr
        frame = frame.join(fixes, "tid", "left").withColumn(head, F.coalesce(F.col("suggested").cast(frame.schema[head].dataType), F.col(head))).drop("suggested").select(*frame.columns)
    return frame


def predict(rels: Relations, rules: list[Rule]) -> DataFrame:
    """(tid, attr, value, rule_id) of rules with a constant head, for tuples that satisfy the body."""
    out = None
    for r in rules:
        part = satisfying(rels, r, "body").select(F.col("tid_t").alias("tid"), F.lit(r.head.left.attr).alias("attr"), F.lit(str(r.head.right)).alias("value"), F.lit(r.rule_id).alias("rule_id"))
        out = part if out is None else out.unionByName(part)
    return out.distinct()


class IncrementalStats:
    """Support and confidence of an equality rule under appends: only group sizes are kept, and those of new rows are added."""

    def __init__(self, r: Rule):
        self.rule, self.keys, self.head = r, [p.left.attr for p in r.body], r.head.left.attr

    def state(self, frame: DataFrame) -> DataFrame:
        return frame.groupBy(*self.keys, self.head).agg(F.count(F.lit(1)).alias("n"))

    def update(self, state: DataFrame, new: DataFrame) -> DataFrame:
        return state.unionByName(self.state(new)).groupBy(*self.keys, self.head).agg(F.sum("n").alias("n"))

    def stats(self, state: DataFrame) -> DataFrame:
        known = state.where(" AND ".join(f"{k} IS NOT NULL" for k in self.keys))
        groups = known.groupBy(*self.keys).agg(F.sum("n").alias("n"), F.sum(F.when(F.col(self.head).isNotNull(), F.col("n").cast("decimal(38,0)") * F.col("n"))).alias("same"))
        sums = groups.agg(F.coalesce(F.sum(F.col("n").cast("decimal(38,0)") * F.col("n")), F.lit(0)).alias("x"), F.coalesce(F.sum("same"), F.lit(0)).alias("both"))
        return sums.select(F.lit(self.rule.rule_id).alias("rule_id"), F.col("x").cast("long").alias("spset_x"), F.col("both").cast("long").alias("spset_rule"), F.round(F.col("both").cast("double") / F.when(F.col("x") > 0, F.col("x").cast("double")), 6).alias("conf"))


def save_rules(rules: list[Rule], spark, path: str) -> None:
    """Rules as a parquet table: rule_id, text."""
    spark.createDataFrame([(r.rule_id, r.to_text()) for r in rules], "rule_id string, text string").coalesce(1).write.mode("overwrite").parquet(path)


def load_rules(spark, path: str) -> list[Rule]:
    from rulediv.plans.rules import parse

    return [parse(r.text, r.rule_id) for r in spark.read.parquet(path).orderBy("rule_id").collect()]


def implied(rules: list[Rule]) -> list[Rule]:
    """Rules that a less restrictive rule of the set makes redundant."""
    return [r for r in rules if any(o.less_restrictive(r, strict=True) for o in rules)]


