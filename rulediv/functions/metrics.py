"""Accuracy measures of rule sets by the errors they find."""

from __future__ import annotations

import math
import random
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.functions.errors import violations
from rulediv.plans.evaluate import Relations
from rulediv.plans.rules import Rule


def by_cells(rules: list[Rule]) -> bool:
    """Whether tuples that agree on the rules' attributes violate them alike: rules over one relation, without models or ids."""
    return len({name for r in rules for _, name in r.atoms}) == 1 and not any(p.is_model or "tid" in (getattr(p.left, "attr", ""), getattr(p.right, "attr", "")) for r in rules for p in (*r.body, r.head))


def cell_relations(rels: Relations, rules: list[Rule]) -> Relations:
    """The one relation of rules that go by cells, a row a cell; ids are structs of the cell's least id, its size n and its ids' sum."""
    name = rules[0].atoms[0][1]
    attrs = sorted({a.split(".", 1)[1] for r in rules for a in r.attribute_cover})
    cells = rels[name].groupBy(*attrs).agg(F.min("tid").alias("id"), F.count(F.lit(1)).alias("n"), F.sum(F.col("tid").cast("decimal(38,0)")).cast("decimal(38,0)").alias("sum"))
    return Relations({name: cells.select(*attrs, F.struct("id", "n", "sum").alias("tid"))})


def violations_of(rels: Relations, rules: list[Rule], truth: DataFrame | None = None) -> DataFrame:
    """rule_id, tid_t, tid_s (null for unary heads), w and, with planted errors (tid), real: the violations of all rules.

    For rules over one relation a row stands for all w pairs of tuples of two cells, which are tuples that agree on the rules' attributes and on being planted; ids are then structs of a cell's least id, its size and whether it is planted. So pairs of a hot key are counted, not made. Of other rules each row is a pair."""
    if not by_cells(rules):
        found = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), (violations(rels, r) for r in rules))
        found = found if "tid_s" in found.columns else found.withColumn("tid_s", F.lit(None).cast("long"))
        found = found.withColumn("w", F.lit(1).cast("decimal(38,0)"))
        if truth is None:
            return found
        planted = truth.select("tid").distinct()
        marked = found.join(planted.select(F.col("tid").alias("tid_t"), F.lit(True).alias("_x")), "tid_t", "left").join(planted.select(F.col("tid").alias("tid_s"), F.lit(True).alias("_y")), "tid_s", "left")
        return marked.withColumn("real_t", F.col("_x").isNotNull()).withColumn("real_s", F.col("_y").isNotNull()).drop("_x", "_y")
    name = rules[0].atoms[0][1]
    attrs = sorted({a.split(".", 1)[1] for r in rules for a in r.attribute_cover})
    frame = rels[name]
    if truth is not None:
        frame = frame.join(truth.select("tid").distinct().withColumn("_real", F.lit(True)), "tid", "left")
    real = F.col("_real").isNotNull() if truth is not None else F.lit(False)
    cells = frame.groupBy(*attrs, real.alias("real")).agg(F.count(F.lit(1)).alias("n"), F.min("tid").alias("id")).select(*attrs, F.struct("id", "n", "real").alias("tid"))
    cells = cells.cache()
    local = Relations({name: cells})
    found = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), (violations(local, r) for r in rules))
    if "tid_s" not in found.columns:
        found = found.withColumn("tid_s", F.lit(None).cast(found.schema["tid_t"].dataType))
    weight = F.col("tid_t.n").cast("decimal(38,0)") * F.coalesce(F.col("tid_s.n"), F.lit(1))
    out = found.withColumn("w", weight.cast("decimal(38,0)"))
    return out if truth is None else out.withColumn("real_t", F.col("tid_t.real")).withColumn("real_s", F.coalesce(F.col("tid_s.real"), F.lit(False)))


def error_coverage_ratio(found: DataFrame, some: list[str]) -> DataFrame:
    """One row ratio: distinct violations of some rules over those of all (rows of `violations_of`)."""
    marked = found.groupBy("tid_t", "tid_s", "w").agg(F.max(F.col("rule_id").isin(some)).alias("mine"))
    mine = F.sum(F.when(F.col("mine"), F.col("w"))).cast("double")
    return marked.agg(F.round(F.coalesce(mine, F.lit(0.0)) / F.sum("w").cast("double"), 6).alias("ratio"))


def error_dissimilarity(found: DataFrame, n_rules: int, printed_form: bool = False) -> DataFrame:
    """One row jd: mean Jaccard distance of the rules' violation sets over ordered pairs of distinct rules.

    Pairs of rules are counted from each violation's set of rules, never from pairs of violations. The printed form divides the difference instead of the shared part by the union. Fewer than two rules have none: null."""
    pairs_in_all = n_rules * (n_rules - 1)
    if not pairs_in_all:
        return found.agg(F.lit(None).cast("double").alias("jd"))
    sizes = found.groupBy("rule_id").agg(F.sum("w").cast("double").alias("n"))
    shared = found.groupBy("tid_t", "tid_s", "w").agg(F.sort_array(F.collect_set("rule_id")).alias("r")).groupBy("r").agg(F.sum("w").cast("double").alias("n"))
    pairs = shared.select(F.explode("r").alias("a"), "r", "n").select("a", F.explode("r").alias("b"), "n").where("a <> b").groupBy("a", "b").agg(F.sum("n").alias("both"))
    ordered = sizes.select(F.col("rule_id").alias("a"), F.col("n").alias("n_a")).crossJoin(sizes.select(F.col("rule_id").alias("b"), F.col("n").alias("n_b"))).where("a <> b").join(pairs, ["a", "b"], "left").fillna(0, ["both"])
    union = F.col("n_a") + F.col("n_b") - F.col("both")
    distance = (F.col("n_a") - F.col("both")) / union if printed_form else 1 - F.col("both") / union
    # Rules without violations are at distance 1 from all others.
    return ordered.agg(F.round((F.coalesce(F.sum(distance), F.lit(0.0)) + (F.lit(pairs_in_all) - F.count(F.lit(1)))) / pairs_in_all, 6).alias("jd"))


def error_prf(found: DataFrame, planted: int, unit: str = "pair") -> DataFrame:
    """precision, recall, f1 of `violations_of` rows that know planted errors, of which there are so many. A violating pair is real if one of its tuples is planted; recall is over planted tuples. With unit 'tuple' precision is over tuples of violations."""
    pairs = found.select("tid_t", "tid_s", "w", "real_t", "real_s").distinct()
    struct = found.schema["tid_t"].dataType.typeName() == "struct"
    size = F.col("tid.n").cast("double") if struct else F.lit(1.0)
    tuples = pairs.select(F.col("tid_t").alias("tid"), F.col("real_t").alias("real")).union(pairs.select("tid_s", "real_s")).where("tid IS NOT NULL").distinct()
    seen = tuples.agg(F.coalesce(F.sum(F.when(F.col("real"), size)), F.lit(0.0)).alias("hit"), F.coalesce(F.sum(size), F.lit(0.0)).alias("all"))
    weighed = pairs.agg(F.coalesce(F.sum(F.when(F.col("real_t") | F.col("real_s"), F.col("w"))).cast("double"), F.lit(0.0)).alias("right"), F.sum("w").cast("double").alias("whole"))
    both = seen.crossJoin(weighed)
    precision = F.col("right") / F.nullif(F.col("whole"), F.lit(0.0)) if unit == "pair" else F.col("hit") / F.nullif(F.col("all"), F.lit(0.0))
    shown = both.select(precision.alias("p"), (F.col("hit") / F.lit(float(max(1, planted)))).alias("r"))
    return shown.select(F.round("p", 6).alias("precision"), F.round("r", 6).alias("recall"), F.round(2 * F.col("p") * F.col("r") / F.nullif(F.col("p") + F.col("r"), F.lit(0.0)), 6).alias("f1"))


class ErrorTable:
    """All measures of any subset of some rules from two small tables: pairs, and tuples, in violation, counted by the set of rules that they violate. What reaches the driver is a row for each such set that occurs."""

    def __init__(self, found: DataFrame, planted: int):
        struct = found.schema["tid_t"].dataType.typeName() == "struct"
        size = F.col("tid.n").cast("double") if struct else F.lit(1.0)
        rules = F.sort_array(F.collect_set("rule_id")).alias("rules")
        pairs = found.groupBy("tid_t", "tid_s", "w", (F.col("real_t") | F.col("real_s")).alias("real")).agg(rules)
        sides = found.select("rule_id", F.col("tid_t").alias("tid"), F.col("real_t").alias("real")).union(found.select("rule_id", "tid_s", "real_s")).where("tid IS NOT NULL")
        tuples = sides.groupBy("tid", "real").agg(rules)
        self.pairs = [(frozenset(r["rules"]), r["real"], float(r["w"])) for r in pairs.groupBy("rules", "real").agg(F.sum("w").cast("double").alias("w")).collect()]
        self.tuples = [(frozenset(r["rules"]), r["real"], float(r["n"])) for r in tuples.groupBy("rules", "real").agg(F.sum(size).alias("n")).collect()]
        self.planted = planted

    @classmethod
    def of(cls, rels: Relations, rules: list[Rule], truth: DataFrame, planted: int) -> "ErrorTable":
        """The table of some rules' violations and planted errors (tid). For rules of equalities over one relation no violation is made: how many pairs agree on just these attributes follows from how many agree on at least those, which groups give, and says what rules the pairs violate."""
        from rulediv.operators.space import AGREE_ATTRS

        plain = by_cells(rules) and all(len(r.atoms) == 2 and len(r.pivots) == 2 and all(p.op == "=" and not p.unary and p.left.attr == p.right.attr for p in (*r.body, r.head)) for r in rules)
        attrs = sorted({p.left.attr for r in rules for p in (*r.body, r.head)}) if plain else []
        name = rules[0].atoms[0][1] if rules else ""
        if plain and len(attrs) <= AGREE_ATTRS and all(r.body for r in rules) and rels[name].schema["tid"].dataType.typeName() in ("long", "integer"):
            table = cls.__new__(cls)
            table.planted = planted
            if table._by_agreement(rels[name], name, rules, attrs, truth):
                return table
        return cls(violations_of(rels, rules, truth), planted)

    def _by_agreement(self, frame: DataFrame, name: str, rules: list[Rule], attrs: list[str], truth: DataFrame) -> bool:
        """Fills the table, but for tuples without a planted error, of which nothing is asked; False where an attribute can't be counted by codes."""
        from rulediv.operators.space import RuleSpace, Signature, constant, equality

        marked = frame.join(truth.select("tid").distinct().withColumn("_planted", F.lit(1)), "tid", "left").fillna(0, ["_planted"])
        space = RuleSpace(name, marked, [*(equality(a) for a in attrs), constant("_planted", "=", 0)], attrs)
        columns = [F.col(a).alias(f"a{i}") for i, a in enumerate(space._attrs)]
        # The first bit: no planted error.
        cells = marked.select(*columns, space._nulls().alias("nulls"), space._bits().alias("bits"), F.col("tid").cast("long").alias("tid")).groupBy(*space._columns, "nulls", "bits").agg(F.count(F.lit(1)).alias("n"), F.min("tid").alias("id"))
        space._cells = cells.cache()
        everything = (1 << len(attrs)) - 1
        try:
            bits = [(sum(1 << space._place[p.left.attr] for p in r.body), space._place[r.head.left.attr]) for r in rules]
            order, members, others = space._coded([Signature(b & ~(1 << h)) for b, h in bits], [h for _, h in bits], "members")
            counts = None if others else space.agreements()
            if counts is None:
                return False
            agree = dict(zip(("all", "clean"), counts))
            found = {}
            for m in range(1, everything + 1):
                if agree["all"][m]:
                    broken = frozenset(r.rule_id for r, (b, h) in zip(rules, bits) if m & b == b and not m >> h & 1)
                    if broken:
                        for real, w in ((False, agree["clean"][m]), (True, agree["all"][m] - agree["clean"][m])):
                            found[broken, real] = found.get((broken, real), 0) + w
            self.pairs = [(broken, real, float(w)) for (broken, real), w in found.items() if w]
            sets = members.select(F.explode("ids").alias("id"), "sigs").groupBy("id").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("sigs")))).alias("sigs"))

            counted = sets.join(space.cells.where("bits = 0").select("id", "n"), "id").groupBy("sigs").agg(F.sum("n").alias("n")).collect()
            self.tuples = [(frozenset(rules[order[j]].rule_id for j in row["sigs"]), True, float(row["n"])) for row in counted]
        finally:
            space.cells.unpersist()
        return True

    def prf(self, names: list[str]) -> tuple[float, float, float]:
        """Precision over violating pairs, recall over planted tuples, F1."""
        some = set(names)
        whole = sum(w for r, _, w in self.pairs if r & some)
        precision = sum(w for r, real, w in self.pairs if real and r & some) / whole if whole else 0.0
        recall = sum(n for r, real, n in self.tuples if real and r & some) / max(1, self.planted)
        return precision, recall, 2 * precision * recall / (precision + recall) if precision + recall else 0.0

    def coverage(self, names: list[str]) -> float:
        some, whole = set(names), sum(w for _, _, w in self.pairs)
        return sum(w for r, _, w in self.pairs if r & some) / whole if whole else 0.0

    def distance(self, a: str, b: str) -> float:
        """Jaccard distance of two rules' violations; 1 for rules without any."""
        either = sum(w for r, _, w in self.pairs if a in r or b in r)
        return 1 - sum(w for r, _, w in self.pairs if a in r and b in r) / either if either else 1.0

    def useful(self, name: str, sample: int = 10, seed: int = 0) -> int:
        """1 if of `sample` violating pairs of a rule, drawn by their numbers, all alike (or all, if there are no more), at least half are real."""
        real, whole = (int(sum(w for r, x, w in self.pairs if name in r and (x or not only))) for only in (True, False))
        drawn = random.Random(f"{seed} {name}").sample(range(whole), min(sample, whole))
        return int(whole > 0 and 2 * sum(i < real for i in drawn) >= len(drawn))

    def dissimilarity(self, names: list[str]) -> float:
        far = [self.distance(a, b) for i, a in enumerate(names) for b in names[:i]]
        return sum(far) / len(far) if far else 1.0


def useful_rules(found: DataFrame, known: DataFrame | None = None, sample: int = 10, seed: int = 0) -> DataFrame:
    """(rule_id, label) from planted truth in place of an expert: of `sample` violations of a rule, drawn by a seeded hash, at least half are real and none of the rules that a user has already used (`known`, their violations) finds them."""
    keys = found if known is None else found.join(known.select("tid_t", "tid_s").distinct(), ["tid_t", "tid_s"], "left_anti")
    new = keys.select("rule_id", "tid_t", "tid_s", F.lit(True).alias("new")).distinct()
    drawn = found.withColumn("draw", F.row_number().over(Window.partitionBy("rule_id").orderBy(F.xxhash64("tid_t", "tid_s", F.lit(seed)), "tid_t", "tid_s"))).where(F.col("draw") <= sample)
    marked = drawn.join(new, ["rule_id", "tid_t", "tid_s"], "left")
    hit = F.avg(F.when(F.col("new").isNotNull() & (F.col("real_t") | F.col("real_s")), 1.0).otherwise(0.0))
    return marked.groupBy("rule_id").agg((hit >= 0.5).cast("int").alias("label"))


def t_test(a: list[float], b: list[float]) -> tuple[float, float]:
    """Student's two-sample t and its two-sided p, equal variances; the p by the regularised incomplete beta function."""
    n, m = len(a), len(b)
    ma, mb = sum(a) / n, sum(b) / m
    dof = n + m - 2
    var = (sum((x - ma) ** 2 for x in a) + sum((x - mb) ** 2 for x in b)) / dof
    if var == 0:
        return (0.0, 1.0) if ma == mb else (math.copysign(math.inf, ma - mb), 0.0)
    t = (ma - mb) / math.sqrt(var * (1 / n + 1 / m))
    return t, _beta(dof / (dof + t * t), dof / 2, 0.5)


def _beta(x: float, a: float, b: float) -> float:
    """Regularised incomplete beta function by its continued fraction."""
    if x <= 0 or x >= 1:
        return float(x >= 1)
    if x > (a + 1) / (a + b + 2):
        return 1 - _beta(1 - x, b, a)
    front = math.exp(a * math.log(x) + b * math.log1p(-x) + math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b)) / a
    c, d = 1.0, 1 / (1 - (a + b) * x / (a + 1))
    out = d
    for i in range(1, 400):
        for num in (i * (b - i) * x / ((a + 2 * i - 1) * (a + 2 * i)), -(a + i) * (a + b + i) * x / ((a + 2 * i) * (a + 2 * i + 1))):
            d = 1 / (1 + num * d)
            c = 1 + num / c
            out *= c * d
        if abs(c * d - 1) < 1e-14:
            break
    return front * out
