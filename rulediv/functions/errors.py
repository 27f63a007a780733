"""Error measures of a rule on data: violating pairs (G1), tuples in a violation (G2), tuples to delete until it holds (G3)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulediv.plans.evaluate import Relations, _count_part, satisfying
from rulediv.plans.rules import Rule, Term


def violations(rels: Relations, r: Rule) -> DataFrame:
    """rule_id, tid_t[, tid_s] of pairs (tuples) on which the body holds and the head does not.

    For an equality head with equality keys, keys under which only one head value occurs are dropped before any pair is made."""
    kept = rels
    equalities = [p for p in r.body if p.op == "=" and not p.unary]
    plain = len(r.atoms) == 2 and r.head.op == "=" and not r.head.unary and len(set(r.relations.values())) == 1
    if plain and equalities and all(p.left.attr == p.right.attr for p in (*equalities, r.head)):
        name = r.atoms[0][1]
        keys, head = [p.left.attr for p in equalities], r.head.left.attr
        frame = rels[name]
        # A null head value violates as well as a second value does.
        mixed = frame.groupBy(*keys).agg(F.min(head).alias("low"), F.max(head).alias("high"), F.count(F.when(F.col(head).isNull(), 1)).alias("unknown")).where("low <> high or unknown > 0").select(*keys)
        kept = Relations({**rels.frames, name: frame.join(mixed, keys, "left_semi")}, rels.models, rels.keys)
    found = satisfying(kept, r, "violations")
    return found.select(F.lit(r.rule_id).alias("rule_id"), *found.columns)


def g1(rels: Relations, r: Rule) -> DataFrame:
    """One row g1: the difference of two counts; no pair is made where counts need none."""
    x = _count_part(rels, r, "body").withColumnRenamed("n", "x")
    return x.crossJoin(_count_part(rels, r, "rule")).select(F.lit(r.rule_id).alias("rule_id"), (F.col("x") - F.col("n")).cast("long").alias("g1"))


def g2(rels: Relations, r: Rule) -> DataFrame:
    """One row g2: distinct tuples that are in a violation. Tuples that agree on the rule's attributes are in violations together, so they are counted as cells, and no pair of tuples is made; rules over several relations, or with models, need their pairs."""
    if len(set(r.relations.values())) == 1 and not any(p.is_model for p in (*r.body, r.head)):
        name, attrs = r.atoms[0][1], sorted({a.split(".", 1)[1] for a in r.attribute_cover})
        cells = rels[name].groupBy(*attrs).agg(F.count(F.lit(1)).alias("n")).select(*attrs, F.struct(*attrs, "n").alias("tid"))
        found = violations(Relations({name: cells}), r)
        sides = [found.select(F.col(c).alias("tid")) for _, c in zip(r.pivots, ("tid_t", "tid_s"))]
        both = sides[0] if len(sides) == 1 else sides[0].unionByName(sides[1])
        return both.distinct().agg(F.coalesce(F.sum("tid.n"), F.lit(0)).cast("long").alias("g2")).select(F.lit(r.rule_id).alias("rule_id"), "g2")
    found = violations(rels, r)
    sides = [found.select(F.lit(r.relations[v]).alias("rel"), F.col(c).alias("tid")) for v, c in zip(r.pivots, ("tid_t", "tid_s"))]
    both = sides[0] if len(sides) == 1 else sides[0].unionByName(sides[1])
    return both.distinct().agg(F.count(F.lit(1)).cast("long").alias("g2")).select(F.lit(r.rule_id).alias("rule_id"), "g2")


def rule_holds(rels: Relations, r: Rule) -> bool:
    """Whether a relation satisfies a rule: no violation; the search ends at the first."""
    return violations(rels, r).isEmpty()


def all_hold(rels: Relations, rules: list[Rule]) -> bool:
    return all(rule_holds(rels, r) for r in rules)


def g3_fd(rels: Relations, r: Rule) -> DataFrame:
    """One row g3 of a functional dependency, exactly: in each group all but the most frequent value. Tuples with an unknown key never violate; an unknown head value never agrees, not even with itself, and goes as a class of its own."""
    name = r.atoms[0][1]
    keys, head = [p.left.attr for p in r.body], r.head.left.attr
    known = rels[name].where(" AND ".join(f"{k} IS NOT NULL" for k in keys))
    classes = known.groupBy(*keys, head).agg(F.count(F.lit(1)).alias("n")).withColumn("live", F.when(F.col(head).isNotNull(), F.col("n")).otherwise(0))
    groups = classes.groupBy(*keys).agg((F.sum("n") - F.max("live")).alias("lost"))
    return groups.agg(F.coalesce(F.sum("lost"), F.lit(0)).cast("long").alias("g3")).select(F.lit(r.rule_id).alias("rule_id"), "g3")


def g3_unary(rels: Relations, r: Rule) -> DataFrame:
    """One row g3 of a rule with a unary head: the violating tuples themselves."""
    return violations(rels, r).agg(F.count(F.lit(1)).cast("long").alias("g3")).select(F.lit(r.rule_id).alias("rule_id"), "g3")


def g3_cover(rels: Relations, r: Rule, checkpoint=None, seed: int = 7) -> DataFrame:
    """(tid) of a vertex cover of the conflict graph, at most twice the least one: the ends of a maximal matching.

    Each round every edge draws a number; an edge that is least at both ends joins the matching and its ends leave the graph. Self-conflicts (a tuple against itself) put the tuple in the cover at once. Edges shrink by a constant share a round; each round is cut from its lineage."""
    keep = checkpoint or (lambda df: df.checkpoint())
    pairs = violations(rels, r)
    loops = pairs.where("tid_t = tid_s").select(F.col("tid_t").alias("tid")).distinct()
    edges = keep(pairs.where("tid_t <> tid_s").select(F.least("tid_t", "tid_s").alias("a"), F.greatest("tid_t", "tid_s").alias("b")).distinct().join(loops.withColumnRenamed("tid", "a"), "a", "left_anti").join(loops.withColumnRenamed("tid", "b"), "b", "left_anti"))
    cover, turn = [loops], 0
    while not edges.isEmpty():
        drawn = edges.select("a", "b", F.struct(F.xxhash64("a", "b", F.lit(seed + turn)).alias("h"), "a", "b").alias("draw"))
        ends = drawn.select(F.col("a").alias("tid"), "draw").unionByName(drawn.select(F.col("b").alias("tid"), "draw"))
        least = ends.groupBy("tid").agg(F.min("draw").alias("draw"))
        chosen = keep(least.groupBy("draw").agg(F.count(F.lit(1)).alias("n")).where("n = 2").select("draw.a", "draw.b"))
        gone = keep(chosen.select(F.col("a").alias("tid")).unionByName(chosen.select(F.col("b").alias("tid"))))
        cover.append(gone)
        edges = keep(edges.join(gone.withColumnRenamed("tid", "a"), "a", "left_anti").join(gone.withColumnRenamed("tid", "b"), "b", "left_anti"))
        turn += 1
    out = cover[0]
    for part in cover[1:]:
        out = out.unionByName(part)
    return out


def measure(rels: Relations, r: Rule, name: str = "G2") -> int:
    """A rule's error count by G1, G2 or G3; G3 is exact for functional dependencies and unary heads and a 2-approximation otherwise."""
    if name == "G1":
        return g1(rels, r).first()["g1"]
    if name == "G2":
        return g2(rels, r).first()["g2"]
    if len(r.pivots) == 1:
        return g3_unary(rels, r).first()["g3"]
    if len(r.atoms) == 2 and all(p.op == "=" and isinstance(p.right, Term) and p.left.attr == p.right.attr for p in (*r.body, r.head)) and r.body:
        return g3_fd(rels, r).first()["g3"]
    return g3_cover(rels, r).count()


def compare_rules(rels: Relations, a: Rule, b: Rule, name: str = "G2") -> int:
    """1 if b finds more errors than a, -1 if fewer, else 0."""
    x, y = measure(rels, a, name), measure(rels, b, name)
    return (y > x) - (y < x)


