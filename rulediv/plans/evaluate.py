"""Rules to DataFrames: explicit satisfying pairs, and counts that need no pairs wherever the rule allows it.

Strategies, in the order of preference (`strategy_of` names the one that is taken):

unary        one variable: conditional sums over a scan
exists       one pivot and other variables: semi-join, then count
groupcount   equalities and unary predicates: sum over keys of the product of both sides' group sizes
incl_excl    up to three <> besides: inclusion and exclusion over the subsets that are turned into =
prefixcount  one inequality besides: running counts of the other side by value within a key
blockjoin    anything else with an equality: join of cells on the keys, residual filter, sum of their products; no join where only one inequality and up to three <> are beside the keys: inclusion and exclusion over running counts
pairtable    a model predicate: from its table of pairs
distinct     existential variables of a binary head: distinct pivots of the join of cells
nested       no equality at all: as blockjoin, by a nested-loop join of cells; for small relations and tests

Cells are the tuples of a variable that agree on all attributes the rule takes of it: they are in the same pairs, so pairs of cells are joined, and pairs of tuples are only counted.

Partial aggregation comes before every exchange, so a key with a third of all rows is one row a task. Counts are decimals of 38 digits."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.plans.rules import Predicate, Rule, Term

WIDE = "decimal(38,0)"
_FLIP = {"=": "=", "<>": "<>", "<": ">", ">": "<", "<=": ">=", ">=": "<="}


class Relations:
    """Relations by name, each with a `tid` column; model predicates' tables of pairs by name."""

    def __init__(self, frames: dict[str, DataFrame], models: dict[str, DataFrame] | None = None, keys: dict[str, set[str]] | None = None):
        self.frames, self.models, self.keys = frames, models or {}, keys or {}

    def __getitem__(self, name: str) -> DataFrame:
        return self.frames[name]


def _column(x, prefix: bool = True) -> Column:
    if isinstance(x, Term):
        return F.col(f"{x.var}__{x.attr}" if prefix else x.attr)
    return F.lit(x)


def holds(p: Predicate, prefix: bool = True) -> Column:
    """The predicate as a column; null where a side is."""
    a, b = _column(p.left, prefix), _column(p.right, prefix)
    return {"=": a == b, "<>": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[p.op]


def _every(conditions: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, conditions, F.lit(True))


def _attrs_of(r: Rule, var: str) -> list[str]:
    terms = [t for p in (*r.body, r.head) for t in (p.left, p.right) if isinstance(t, Term) and t.var == var]
    return sorted({t.attr for t in terms if t.attr != "tid"})


def _side(rels: Relations, r: Rule, var: str, predicates) -> DataFrame:
    """A variable's relation with the attributes that the rule needs, its unary predicates applied, columns named variable__attribute."""
    attrs = _attrs_of(r, var)
    own = rels[r.relations[var]].select(F.col("tid").alias(f"{var}__tid"), *(F.col(a).alias(f"{var}__{a}") for a in attrs))
    return own.where(_every([holds(p) for p in predicates if p.vars == {var} and not p.is_model]))


def _joined(rels: Relations, r: Rule, predicates: list[Predicate]) -> DataFrame:
    """All valuations that satisfy the predicates: sides joined one by one, connected ones first, each with the predicates whose variables are then bound."""
    left, bound = list(r.atoms), []
    frame = None
    done: set[Predicate] = {p for p in predicates if p.unary and not p.is_model}
    while left:
        link = lambda v: sum(1 for p in predicates if p not in done and not p.unary and v in p.vars and p.vars - {v} <= set(bound) and (p.op == "=" or p.is_model))  # noqa: E731, B023
        var = left[0][0] if frame is None else max((v for v, _ in left), key=link)
        left = [(v, n) for v, n in left if v != var]
        side = _side(rels, r, var, predicates)
        if frame is None:
            frame, bound = side, [var]
            continue
        bound.append(var)
        ready = [p for p in predicates if p not in done and p.vars <= set(bound)]
        done |= set(ready)
        plain, models = [p for p in ready if not p.is_model], [p for p in ready if p.is_model]
        for p in models:
            pairs = rels.models[p.model].select(F.col("tid_t").alias(f"{p.left.var}__tid"), F.col("tid_s").alias(f"{p.right.var}__tid")).distinct()
            if p.right.var == var and p.left.var != var:
                frame = frame.join(pairs, f"{p.left.var}__tid")
                side = side.withColumnRenamed(f"{var}__tid", f"{var}__same")
                plain_cond = [F.col(f"{var}__tid") == F.col(f"{var}__same")]
            else:
                frame = frame.join(pairs, f"{p.right.var}__tid")
                side = side.withColumnRenamed(f"{var}__tid", f"{var}__same")
                plain_cond = [F.col(f"{var}__tid") == F.col(f"{var}__same")]
            frame = frame.join(side, _every(plain_cond + [holds(q) for q in plain])).drop(f"{var}__same")
            side = None
            break
        if side is not None:
            frame = frame.join(side, _every([holds(p) for p in plain])) if plain else frame.crossJoin(side)
        for p in models[1:]:
            frame = frame.join(rels.models[p.model].select(F.col("tid_t").alias(f"{p.left.var}__tid"), F.col("tid_s").alias(f"{p.right.var}__tid")).distinct(), [f"{p.left.var}__tid", f"{p.right.var}__tid"], "left_semi")
    return frame


def satisfying(rels: Relations, r: Rule, part: str = "body", distinct_pairs: bool = False) -> DataFrame:
    """Distinct pivots (tid_t[, tid_s]) of valuations that satisfy the body, the whole rule, or violate it (body holds, head does not)."""
    predicates = [*r.body, *([r.head] if part == "rule" else [])]
    frame = _joined(rels, r, predicates)
    if part == "violations":
        if r.head.is_model:
            pairs = rels.models[r.head.model].select(F.col("tid_t").alias(f"{r.head.left.var}__tid"), F.col("tid_s").alias(f"{r.head.right.var}__tid"))
            frame = frame.join(pairs, [f"{r.head.left.var}__tid", f"{r.head.right.var}__tid"], "left_anti")
        else:
            frame = frame.where(~F.coalesce(holds(r.head), F.lit(False)))
    if distinct_pairs and len(r.pivots) == 2:
        frame = frame.where(F.col(f"{r.pivots[0]}__tid") != F.col(f"{r.pivots[1]}__tid"))
    pivots = frame.select(*(F.col(f"{v}__tid").alias(c) for v, c in zip(r.pivots, ("tid_t", "tid_s"))))
    # Two pivots and nothing else are distinct by themselves.
    return pivots if len(r.atoms) == len(r.pivots) else pivots.distinct()


def _split(r: Rule, predicates):
    kinds = {"eq": [], "ne": [], "ineq": [], "model": [], "unary": []}
    for p in predicates:
        kinds["model" if p.is_model else "unary" if p.unary else "eq" if p.op == "=" else "ne" if p.op == "<>" else "ineq"].append(p)
    return kinds


def strategy_of(r: Rule) -> str:
    kinds = _split(r, (*r.body, r.head))
    if len(r.atoms) == 1:
        return "unary"
    if len(r.pivots) == 1:
        return "exists"
    if len(r.atoms) > 2:
        return "distinct"
    if kinds["model"]:
        return "pairtable"
    if not kinds["ineq"]:
        return "groupcount" if not kinds["ne"] else "incl_excl" if len(kinds["ne"]) <= 3 else "blockjoin"
    if len(kinds["ineq"]) == 1 and not kinds["ne"]:
        return "prefixcount"
    return "blockjoin" if any(p.op == "=" and not p.unary for p in r.body) else "nested"


def _oriented(p: Predicate, first: str) -> Predicate:
    return p if p.left.var == first else Predicate(p.right, _FLIP[p.op], p.left)


def _keys(predicates, first: str) -> tuple[list[str], list[str]]:
    turned = [_oriented(p, first) for p in predicates]
    return [p.left.attr for p in turned], [p.right.attr for p in turned]


def _grouped(rels, r, var, predicates, keys, name) -> DataFrame:
    """Group sizes of a side by its key; rows with a null key satisfy no equality."""
    side = _side(rels, r, var, predicates)
    named = side.select(*(F.col(f"{var}__{k}").alias(f"k{i}") for i, k in enumerate(keys))).where(_every([F.col(f"k{i}").isNotNull() for i in range(len(keys))]))
    return named.groupBy(*(f"k{i}" for i in range(len(keys)))).agg(F.count(F.lit(1)).cast(WIDE).alias(name))


def _pair_count(rels: Relations, r: Rule, predicates) -> DataFrame:
    """One row n: pairs that satisfy unary predicates and equalities."""
    t, s = r.pivots
    kinds = _split(r, predicates)
    left, right = _keys(kinds["eq"], t)
    one = _grouped(rels, r, t, predicates, left, "n_t")
    other = _grouped(rels, r, s, predicates, right, "n_s")
    mirrored = r.relations[t] == r.relations[s] and left == right and {str(p.rename({t: "x"})) for p in kinds["unary"] if p.vars == {t}} == {str(p.rename({s: "x"})) for p in kinds["unary"] if p.vars == {s}}
    if mirrored:
        return one.agg(F.coalesce(F.sum(F.col("n_t") * F.col("n_t")).cast(WIDE), F.lit(0).cast(WIDE)).alias("n"))
    keys = [f"k{i}" for i in range(len(left))]
    met = one.join(other, keys) if keys else one.crossJoin(other)
    return met.agg(F.coalesce(F.sum(F.col("n_t") * F.col("n_s")).cast(WIDE), F.lit(0).cast(WIDE)).alias("n"))


def _without_ne(rels, r, predicates) -> DataFrame:
    """Inclusion and exclusion: pairs with A <> B are those with both known less those with A = B. Of one inequality besides, each term is counted by running sums."""
    kinds = _split(r, predicates)
    count = _prefix_count if kinds["ineq"] else _pair_count
    rest = [p for p in predicates if p not in kinds["ne"]]
    known = [Predicate(t, "known", "") for p in kinds["ne"] for t in (p.left, p.right)]
    total = None
    t = r.pivots[0]
    guard = {t: [k.left.attr for k in known if k.left.var == t], r.pivots[1]: [k.left.attr for k in known if k.left.var == r.pivots[1]]}
    limited = Relations({v: rels[r.relations[v]].where(_every([F.col(a).isNotNull() for a in guard[v]])) for v in r.pivots})
    local = Rule(tuple((v, v) for v in r.pivots), r.body, r.head)
    for n in range(len(kinds["ne"]) + 1):
        for turned in combinations(kinds["ne"], n):
            term = count(limited, local, [*rest, *(Predicate(p.left, "=", p.right) for p in turned)]).select((F.col("n") * (-1) ** n).alias("n"))
            total = term if total is None else total.unionByName(term)
    return total.agg(F.sum("n").cast(WIDE).alias("n"))


#: Ranges of values into which running sums are cut.
RANGES = 256


def running_sum(df: DataFrame, keys: list[str], value: str, number: str, name: str, ascending: bool = True) -> DataFrame:
    """The rows with the sum of a number over the rows of the same keys up to the value, own one included. Rows are distinct by keys and value.

    Values are cut into ranges by quantiles; sums run within a range, and ranges' totals are added, so that a key with all rows, or no key at all, is no single task's. Values that have no quantiles (texts) make one range."""
    kind = df.schema[value].dataType.typeName()
    if kind in ("string", "boolean", "binary", "array", "struct", "map"):
        cut = df.withColumn("_range", F.lit(0))
    else:
        cuts = df.agg(F.approx_percentile(value, [i / RANGES for i in range(1, RANGES)], 10 * RANGES).alias("_cuts"))
        # One row of an array.
        steps = F.array(*(F.lit(1 << i) for i in reversed(range(RANGES.bit_length() - 1))))
        place = F.aggregate(steps, F.lit(0), lambda at, step: F.when((at + step <= F.size("_cuts")) & (F.get("_cuts", at + step - 1) <= F.col(value)), at + step).otherwise(at))
        cut = df.crossJoin(F.broadcast(cuts)).withColumn("_range", F.when(F.col("_cuts").isNull(), 0).otherwise(place)).drop("_cuts")
    turn = (lambda c: F.col(c).asc()) if ascending else (lambda c: F.col(c).desc())
    inner = Window.partitionBy(*keys, "_range").orderBy(turn(value)).rowsBetween(Window.unboundedPreceding, 0)
    totals = cut.groupBy(*keys, "_range").agg(F.sum(number).cast(WIDE).alias("_sum"))
    outer = Window.partitionBy(*keys).orderBy(turn("_range")).rowsBetween(Window.unboundedPreceding, -1)
    before = totals.withColumn("_before", F.coalesce(F.sum("_sum").over(outer), F.lit(0).cast(WIDE))).select(*(F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)), F.col("_range").alias("_at"), "_before")
    on = F.col("_range") == F.col("_at")
    for i, k in enumerate(keys):
        on = on & F.col(k).eqNullSafe(F.col(f"_k{i}"))
    return cut.withColumn("_own", F.sum(number).over(inner).cast(WIDE)).join(before, on).withColumn(name, (F.col("_own") + F.col("_before")).cast(WIDE)).drop("_own", "_before", "_at", "_range", *(f"_k{i}" for i in range(len(keys))))


def _prefix_count(rels, r, predicates) -> DataFrame:
    """Pairs with equalities and one inequality: both sides' sizes by key and value; each of t's rows counts s's rows on the right side of its value by a running sum."""
    t, s = r.pivots
    kinds = _split(r, predicates)
    bound = _oriented(kinds["ineq"][0], t)
    left, right = _keys(kinds["eq"], t)
    one = _grouped(rels, r, t, predicates, [*left, bound.left.attr], "n_t").withColumn("n_s", F.lit(0).cast(WIDE))
    other = _grouped(rels, r, s, predicates, [*right, bound.right.attr], "n_s").withColumn("n_t", F.lit(0).cast(WIDE))
    keys, value = [f"k{i}" for i in range(len(left))], f"k{len(left)}"
    both = one.unionByName(other).groupBy(*keys, value).agg(F.sum("n_t").alias("n_t"), F.sum("n_s").alias("n_s"))
    both = running_sum(both, keys, value, "n_s", "upto", bound.op in (">", ">="))
    seen = F.col("upto") - (F.col("n_s") if bound.op in ("<", ">") else F.lit(0))
    return both.select((F.col("n_t") * seen).cast(WIDE).alias("n")).agg(F.coalesce(F.sum("n").cast(WIDE), F.lit(0).cast(WIDE)).alias("n"))


def _cell_count(rels: Relations, r: Rule, part: str) -> DataFrame:
    """One row n: distinct pivots by cells, of rules without model predicates and ids."""
    frames = {}
    for v, name in r.atoms:
        attrs = _attrs_of(r, v)
        # Without attributes all rows are one cell, and no rows none.
        cells = rels[name].groupBy(*attrs).agg(F.count(F.lit(1)).alias("n")).where("n > 0")
        frames[v] = cells.select(*attrs, F.struct(*attrs, "n").alias("tid"))
    found = satisfying(Relations(frames), Rule(tuple((v, v) for v, _ in r.atoms), r.body, r.head), part)
    size = reduce(lambda a, b: a * b, (F.col(f"{c}.n").cast(WIDE) for _, c in zip(r.pivots, ("tid_t", "tid_s"))))
    return found.agg(F.coalesce(F.sum(size.cast(WIDE)).cast(WIDE), F.lit(0).cast(WIDE)).alias("n"))


def _count_part(rels: Relations, r: Rule, part: str) -> DataFrame:
    predicates = [*r.body, *([r.head] if part == "rule" else [])]
    every = (*r.body, r.head)
    kinds = _split(r, predicates)
    models = any(p.is_model for p in every)
    if len(r.atoms) == 2 and len(r.pivots) == 2 and not kinds["model"] and len(kinds["ne"]) <= 3 and len(kinds["ineq"]) <= 1:
        if kinds["ne"]:
            return _without_ne(rels, r, predicates)
        return _prefix_count(rels, r, predicates) if kinds["ineq"] else _pair_count(rels, r, predicates)
    if len(r.atoms) > 1 and not models and not any("tid" in (getattr(p.left, "attr", ""), getattr(p.right, "attr", "")) for p in every):
        return _cell_count(rels, r, part)
    return satisfying(rels, r, part).agg(F.count(F.lit(1)).cast(WIDE).alias("n"))


def _reflexive(rels: Relations, r: Rule, predicates) -> DataFrame:
    """Tuples that satisfy the predicates with themselves."""
    own = [p.rename({v: "x" for v in r.pivots}) for p in predicates]
    attrs = rels[r.relations[r.pivots[0]]]
    return attrs.where(_every([holds(p, prefix=False) for p in own])).agg(F.count(F.lit(1)).cast(WIDE).alias("n"))


def stats(rels: Relations, r: Rule, distinct_pairs: bool = False) -> DataFrame:
    """One row: rule_id, spset_x, spset_rule, supp, conf. Support of a unary head is the square of its number of tuples; confidence is null where the body holds nowhere."""
    parts = []
    for part in ("body", "rule"):
        n = _count_part(rels, r, part)
        if distinct_pairs and len(r.pivots) == 2 and r.relations[r.pivots[0]] == r.relations[r.pivots[1]]:
            if len(r.atoms) == 2 and strategy_of(r) != "pairtable":
                same = _reflexive(rels, r, [*r.body, *([r.head] if part == "rule" else [])]).withColumnRenamed("n", "same")
                n = n.crossJoin(same).select((F.col("n") - F.col("same")).cast(WIDE).alias("n"))
            else:
                n = satisfying(rels, r, part, True).agg(F.count(F.lit(1)).cast(WIDE).alias("n"))
        parts.append(n)
    # Each side is one row.
    both = parts[0].withColumnRenamed("n", "n_x").crossJoin(parts[1].withColumnRenamed("n", "n_rule"))
    supp = F.col("n_rule") * F.col("n_rule") if len(r.pivots) == 1 else F.col("n_rule")
    conf = F.round(F.col("n_rule").cast("double") / F.when(F.col("n_x") > 0, F.col("n_x").cast("double")), 6)
    return both.select(F.lit(r.rule_id).alias("rule_id"), F.col("n_x").cast("long").alias("spset_x"), F.col("n_rule").cast("long").alias("spset_rule"), supp.cast("long").alias("supp"), conf.alias("conf"))
