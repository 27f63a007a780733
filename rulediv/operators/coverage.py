"""What a rule adds to the pairs that chosen rules cover: exactly from pairs, exactly from counts, or estimated from a sample of its pairs."""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.functions.metrics import by_cells, cell_relations
from rulediv.operators.space import RuleSpace
from rulediv.plans.evaluate import Relations, satisfying
from rulediv.plans.rules import Rule


def covered_pairs(rels: Relations, rules: list[Rule]) -> DataFrame:
    """Distinct pairs that some rule's support holds."""
    out = None
    for r in rules:
        part = satisfying(rels, r, "rule")
        out = part if out is None else out.unionByName(part, allowMissingColumns=True)
    return out.distinct()


def exact_gain(rels: Relations, rule: Rule, chosen: list[Rule]) -> int:
    """Pairs of the rule that no chosen rule covers, by an anti-join of pairs; where the rules go by cells, of pairs of cells, each of which stands for the product of their sizes."""
    if not by_cells([rule, *chosen]):
        own = satisfying(rels, rule, "rule")
        return (own.join(covered_pairs(rels, chosen), own.columns, "left_anti") if chosen else own).count()
    cells = cell_relations(rels, [rule, *chosen])
    own = satisfying(cells, rule, "rule")
    left = own.join(covered_pairs(cells, chosen), own.columns, "left_anti") if chosen else own
    size = F.col("tid_t.n").cast("decimal(38,0)") * (F.col("tid_s.n") if "tid_s" in own.columns else F.lit(1))
    return int(left.agg(F.sum(size.cast("decimal(38,0)")).alias("n")).first()["n"] or 0)


class CountedGain:
    """The same from counts alone, for rules of a space: a conjunction of rules is the conjunction of their predicates, so the union's size follows by inclusion and exclusion over the chosen rules: 2^chosen terms, which `coverage_counter` allows up to EXACT_RULES of them. Counts are shared through the space's memory. Heads on one tuple are no such conjunctions."""

    def __init__(self, space: RuleSpace):
        self.space = space

    def prefetch(self, rules: list[Rule], chosen: list[Rule]) -> None:
        """Count what several rules' gains need in one job."""
        self.space.evaluate([node for r in rules for _, node in self._terms(r, chosen)])

    def __call__(self, rule: Rule, chosen: list[Rule]) -> int:
        terms = self._terms(rule, chosen)
        counts = self.space.evaluate([node for _, node in terms])
        return sum(sign * counts[node][1] for sign, node in terms)

    def _terms(self, rule: Rule, chosen: list[Rule]) -> list:
        own, head = set(rule.parts), rule.parts[-1]
        if any(self.space.unary_head(r.parts[-1]) for r in (rule, *chosen)):
            raise ValueError("coverage by counts is of rules whose heads are on two tuples")
        terms = []
        for n in range(len(chosen) + 1):
            for some in combinations(chosen, n):
                names = own.union(*(r.parts for r in some))
                terms.append(((-1) ** n, (tuple(sorted(names - {head}, key=self.space.order.__getitem__)), head)))
        return terms


def sample_size(error: float, doubt: float) -> int:
    """Elements to draw so that the share is off by more than `error` with probability `doubt` at most (Hoeffding)."""
    return math.ceil(math.log(2 / doubt) / (2 * error**2))


#: Parts into which a rule's groups are hashed, each with its own running sum, and a group's members, each with its own ranks.
PARTS = 256


@dataclass
class Sample:
    """Of `whole` elements a number was drawn uniformly: the masks of choices that hold on drawn pairs, or drawn tuples. Drawn pairs that don't have all the rule's own predicates were drawn in vain."""

    whole: int
    need: int
    masks: np.ndarray | None = None
    tuples: np.ndarray | None = None


def _pair_masks(space: RuleSpace, pairs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns `keep` and the mask of choices that hold on each pair (tid_t, tid_s): comparisons from both tuples' values, tables of pairs by semi-joins of the few drawn pairs."""
    from rulediv.plans.evaluate import holds
    from rulediv.plans.rules import Term

    used = sorted({t.attr for c in space.choices if not c.pairs for p in c.predicates for t in (p.left, p.right) if isinstance(t, Term)} - {"tid"})
    side = lambda v: space.frame.select(F.col("tid").alias(f"tid_{v}"), *(F.col(a).alias(f"{v}__{a}") for a in used))
    pairs = F.broadcast(pairs)
    met = side("t").join(pairs, "tid_t")
    met = side("s").join(F.broadcast(met), "tid_s")
    bits = []
    for i, c in enumerate(space.choices):
        if c.pairs:
            met = met.join(space.pair_table(c.name).join(pairs.select("tid_t", "tid_s").distinct(), ["tid_t", "tid_s"], "left_semi").withColumn(f"_has{i}", F.lit(True)), ["tid_t", "tid_s"], "left")
            condition = F.col(f"_has{i}").isNotNull()
        else:
            condition = F.lit(True)
            for p in c.predicates:
                condition = condition & holds(p)
        bits.append(F.when(condition, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
    return met.select(*keep, sum(bits, F.lit(0).cast("long")).alias("m"))


def sample_rules(space: RuleSpace, rules: list[Rule], m: int, seed: int = 0) -> dict[str, Sample]:
    """Samples of some m elements for each of several rules, drawn uniformly in jobs for all of them; no pair is built that is not drawn.

    Groups of the equalities' key are drawn in proportion to their pairs: first a part of the groups by the parts' totals, then a point on the part's running sum. A drawn pair is a group and two ranks in it; members are ranked by part, so that a group with a third of all rows is no single task's. A comparison takes part by rejection: pairs of the rule without it are drawn, more by its share. Rules with a table of pairs are sampled from that, rules with a head on one tuple from the tuples they cover, both by a seeded hash. What is broadcast and collected is bounded by m and the number of rules."""
    out, plain = {}, []
    if rules and (agreed := space.choice_agreements()) is not None:
        return {r.rule_id: _sample_agreed(space, agreed, r, m, seed) for r in rules}
    for r in rules:
        x = space.signature(r.parts, space.unary_head(r.parts[-1]))
        if x.exists:
            covered = space.covered_tuples(r).cache()
            taken = [row["tid"] for row in covered.orderBy(F.xxhash64("tid", F.lit(seed)), "tid").limit(m).collect()]
            out[r.rule_id] = Sample(covered.count(), 0, tuples=np.array(sorted(taken), dtype=object))
            covered.unpersist()
        elif any(space.by_name[c].pairs for c in r.parts):
            first, need = next(c for c in sorted(r.parts) if space.by_name[c].pairs), space.mask(r.parts)
            own = space.evidence(first).where(F.col("m").bitwiseAND(F.lit(need)) == need)
            masks = [row["m"] for row in own.orderBy(F.xxhash64("tid_t", "tid_s", F.lit(seed)), "tid_t", "tid_s").limit(m).select("m").collect()]
            out[r.rule_id] = Sample(space.evaluate([(r.parts[:-1], r.parts[-1])])[(r.parts[:-1], r.parts[-1])][1], need, np.array(masks, np.int64))
        else:
            plain.append(r)
    if plain:
        out |= _sample_plain(space, plain, m, seed)
    return out


def _sample_agreed(space: RuleSpace, agreed: dict[int, int], rule: Rule, m: int, seed: int) -> Sample:
    """Of equalities alone a pair's mask is what its tuples agree on, and how many pairs have each mask is known: masks are drawn by these numbers, without pairs."""
    need = space.mask(rule.parts)
    own = sorted((mask, n) for mask, n in agreed.items() if mask & need == need)
    whole = sum(n for _, n in own)
    if not whole:
        return Sample(0, need, np.zeros(0, np.int64))
    ends = np.cumsum([float(n) for _, n in own])
    at = np.searchsorted(ends / ends[-1], np.random.default_rng([seed, need]).random(m), "right").clip(0, len(own) - 1)
    return Sample(whole, need, np.array([mask for mask, _ in own], np.int64)[at])


def _sample_plain(space: RuleSpace, rules: list[Rule], m: int, seed: int) -> dict[str, Sample]:
    spark, rng = space.frame.sparkSession, np.random.default_rng(seed)
    loose = [tuple(n for n in r.parts if space.by_name[n].op in ("", "=")) for r in rules]
    signatures = [space.signature(names) for names in loose]
    keys = space._kept(F.col("mask"), space._columns)
    groups = space._sided(space._rolled(signatures), keys).where("n_t > 0 AND n_s > 0").withColumn("w", (F.col("n_t") * F.col("n_s")).cast("decimal(38,0)"))
    groups = groups.withColumn("part", F.pmod(F.xxhash64(*space._columns), F.lit(PARTS))).cache()
    totals = {}
    for row in groups.groupBy("sig", "part").agg(F.sum("w").cast("decimal(38,0)").alias("w")).collect():
        totals.setdefault(row["sig"], []).append((row["part"], int(row["w"])))
    wholes = [sum(w for _, w in totals.get(i, ())) for i in range(len(rules))]
    exact = space.evaluate([(r.parts[:-1], r.parts[-1]) for r in rules])
    columns = {c: [] for c in ("sig", "part", "draw", "x", "y", "z")}
    for i, r in enumerate(rules):
        own = exact[(r.parts[:-1], r.parts[-1])][1]
        if not own or not wholes[i]:
            continue
        draws = min(64 * m, math.ceil(m * wholes[i] / own)) if loose[i] != r.parts else m
        parts = sorted(totals[i])
        ends = np.cumsum([float(w) for _, w in parts])
        which = np.searchsorted(ends / ends[-1], rng.random(draws), "right").clip(0, len(ends) - 1)
        columns["sig"].append(np.full(draws, i))
        columns["part"].append(np.array([p for p, _ in parts])[which])
        columns["draw"].append(np.arange(draws))
        columns["x"].append(rng.random(draws) * np.array([float(w) for _, w in parts])[which])
        columns["y"].append(rng.random(draws))
        columns["z"].append(rng.random(draws))
    if not columns["sig"]:
        groups.unpersist()
        return {r.rule_id: Sample(0, space.mask(r.parts), np.zeros(0, np.int64)) for r in rules}
    points = pa.table({c: np.concatenate(v) for c, v in columns.items()})
    drawn = F.broadcast(spark.createDataFrame(points).select(F.col("sig").cast("int").alias("sig"), F.col("part").cast("long").alias("part"), "draw", "x", "y", "z"))
    run = Window.partitionBy("sig", "part").orderBy(*space._columns)
    # Ends of the groups as numbers that can't leave a gap; the last of a part reaches to infinity.
    placed = groups.withColumn("hi", F.sum("w").over(run.rowsBetween(Window.unboundedPreceding, 0)).cast("double")).withColumn("lo", F.coalesce(F.lag("hi").over(run), F.lit(-1.0))).withColumn("hi", F.when(F.lead("hi").over(run).isNull(), F.lit(float("inf"))).otherwise(F.col("hi")))
    hit = placed.join(drawn, ["sig", "part"]).where((F.col("x") >= F.col("lo")) & (F.col("x") < F.col("hi")))
    rank = lambda u, n: F.least(F.floor(F.col(u) * F.col(n).cast("double")).cast("long"), F.col(n).cast("long") - 1)
    hit = hit.select("sig", "draw", F.xxhash64("sig", *space._columns).alias("g"), rank("y", "n_t").alias("i"), rank("z", "n_s").alias("j"), *space._columns).cache()
    table = spark.createDataFrame([(i, x.keys, x.t, x.s) for i, x in enumerate(signatures)], "sig int, mask long, t long, s long")
    members = space.frame.select("tid", *(F.col(a).alias(c) for a, c in zip(space._attrs, space._columns)), space._nulls().alias("nulls"), space._bits().alias("bits")).crossJoin(F.broadcast(table)).where(F.col("mask").bitwiseAND(F.col("nulls")) == 0)
    has = lambda v: F.col("bits").bitwiseAND(F.col(v)) == F.col(v)
    members = members.select("sig", "tid", *space._kept(F.col("mask"), space._columns), has("t").alias("is_t"), has("s").alias("is_s")).withColumn("g", F.xxhash64("sig", *space._columns))
    # Groups meet by hash first, then by their columns.
    wanted = F.broadcast(hit.select("sig", "g", *(F.col(c).alias(f"k{c}") for c in space._columns)).distinct())
    same = F.lit(True)
    for c in space._columns:
        same = same & F.col(c).eqNullSafe(F.col(f"k{c}"))
    members = members.join(wanted, ["sig", "g"]).where(same).select("sig", "g", "tid", "is_t", "is_s", F.pmod(F.xxhash64("tid"), F.lit(PARTS)).alias("bucket")).cache()
    pairs = hit.select("sig", "g", "draw", "i", "j")
    for side, rank, name in (("is_t", "i", "tid_t"), ("is_s", "j", "tid_s")):
        own = members.where(side)
        sizes = own.groupBy("sig", "g", "bucket").agg(F.count(F.lit(1)).alias("n"))
        starts = sizes.withColumn("start", F.sum("n").over(Window.partitionBy("sig", "g").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n"))
        ranked = own.withColumn("rank", F.row_number().over(Window.partitionBy("sig", "g", "bucket").orderBy("tid")) - 1)
        there = pairs.join(starts, ["sig", "g"]).where((F.col(rank) >= F.col("start")) & (F.col(rank) < F.col("start") + F.col("n"))).withColumn("rank", F.col(rank) - F.col("start"))
        pairs = there.join(ranked.select("sig", "g", "bucket", "rank", F.col("tid").alias(name)), ["sig", "g", "bucket", "rank"]).drop("bucket", "rank", "start", "n")
    met = _pair_masks(space, pairs.select("sig", "tid_t", "tid_s"), ["sig"]).toArrow()
    sig, masks = met.column("sig").to_numpy(), met.column("m").to_numpy()
    found = {i: masks[sig == i] for i in range(len(rules))}
    for frame in (groups, hit, members):
        frame.unpersist()
    return {r.rule_id: Sample(wholes[i], space.mask(r.parts), np.array(found.get(i, []), np.int64)) for i, r in enumerate(rules)}


def gain_from(space: RuleSpace, sample: Sample, chosen: list[Rule], covered: dict | None = None) -> tuple[float, float]:
    """Estimated gain over chosen rules and its standard error, from a rule's sample. Pairs and tuples never cover each other; `covered` has, for chosen rules with a head on one tuple, the sampled tuples that they cover."""
    if sample.tuples is not None:
        taken, whole = len(sample.tuples), sample.whole
        gone = set().union(*((covered or {}).get(r.rule_id, ()) for r in chosen if space.unary_head(r.parts[-1])))
        share = sum(1 for t in sample.tuples if t not in gone) / taken if taken else 0.0
        return whole * share, whole * math.sqrt(share * (1 - share) / taken) if taken else 0.0
    if not len(sample.masks):
        return 0.0, 0.0
    new = sample.masks & sample.need == sample.need
    for r in chosen:
        if not space.unary_head(r.parts[-1]):
            need = space.mask(r.parts)
            new &= sample.masks & need != need
    share = float(new.mean())
    return sample.whole * share, sample.whole * math.sqrt(share * (1 - share) / len(new))


def sampled_gain(space: RuleSpace, rule: Rule, chosen: list[Rule], m: int, seed: int = 0) -> tuple[float, float]:
    """Estimated gain and its standard error from m fresh elements."""
    counter = SampledGain(space, m, seed)
    counter.prefetch([rule], chosen)
    return gain_from(space, counter.samples[rule.rule_id], chosen, counter.covered)


class SampledGain:
    """A counter for tuple coverage that draws a rule's elements once; later rounds only test the remembered samples against the newly chosen rules: pairs on the driver by their masks, tuples by one semi-join a chosen rule. It has no limit on the number of chosen rules."""

    def __init__(self, space: RuleSpace, m: int = 2000, seed: int = 0):
        self.space, self.m, self.seed, self.samples, self.covered, self._tested = space, m, seed, {}, {}, {}

    def prefetch(self, rules: list[Rule], chosen: list[Rule]) -> None:
        fresh = {r.rule_id: r for r in rules if r.rule_id not in self.samples}
        if fresh:
            self.samples |= sample_rules(self.space, list(fresh.values()), self.m, self.seed)
        tuples = {t for s in self.samples.values() if s.tuples is not None for t in s.tuples}
        for r in chosen:
            if self.space.unary_head(r.parts[-1]) and tuples - self._tested.get(r.rule_id, set()):
                ids = self.space.frame.sparkSession.createDataFrame([(t,) for t in sorted(tuples)], self.space.frame.select("tid").schema)
                hit = self.space.covered_tuples(r).join(F.broadcast(ids), "tid", "left_semi").collect()
                self.covered[r.rule_id], self._tested[r.rule_id] = {x["tid"] for x in hit}, set(tuples)

    def bound(self, rule: Rule) -> int:
        """The rule's own elements, which no gain of it or of longer rules exceeds; known before anything is drawn."""
        node = (rule.parts[:-1], rule.parts[-1])
        return self.space.evaluate([node])[node][1]

    def __call__(self, rule, chosen):
        self.prefetch([rule], chosen)
        return gain_from(self.space, self.samples[rule.rule_id], chosen, self.covered)[0]


class UnionSketchGain:
    """A counter that estimates the union of supports by a distinct-count sketch of hashed pairs: for small relations, as every support's pairs are built. `precision` is the sketch's (2^precision buckets)."""

    def __init__(self, rels: Relations, precision: int = 14):
        self.rels, self.precision, self.known = rels, precision, {}

    def _size(self, rules: list[Rule]) -> float:
        key = tuple(sorted(r.rule_id for r in rules))
        if key not in self.known:
            parts = [satisfying(self.rels, r, "rule") for r in rules]
            sketches = [p.select(F.xxhash64(*p.columns).alias("h")).agg(F.hll_sketch_agg("h", self.precision).alias("x")) for p in parts]
            both = sketches[0]
            for p in sketches[1:]:
                both = both.unionByName(p)
            self.known[key] = float(both.agg(F.hll_sketch_estimate(F.hll_union_agg("x")).alias("n")).first()["n"])
        return self.known[key]

    def __call__(self, rule, chosen):
        return max(0.0, self._size([*chosen, rule]) - (self._size(chosen) if chosen else 0.0))


class ExactGain:
    """A counter without any estimation. With a space of equalities alone the numbers of pairs by what they agree on are summed; else pairs, of cells where the rules go by cells, are built and anti-joined for every gain, the unoptimised variant."""

    def __init__(self, rels: Relations, space: RuleSpace | None = None):
        self.rels, self.space = rels, space

    def __call__(self, rule, chosen):
        agreed = self.space.choice_agreements() if self.space is not None else None
        if agreed is None:
            return exact_gain(self.rels, rule, chosen)
        need, others = self.space.mask(rule.parts), [self.space.mask(r.parts) for r in chosen]
        return sum(n for mask, n in agreed.items() if mask & need == need and not any(mask & o == o for o in others))


#: Chosen rules up to which coverage is counted exactly; from one more on it is estimated, as exact counts have 2^chosen terms.
EXACT_RULES = 3


def coverage_counter(space: RuleSpace, k: int, m: int = 2000, seed: int = 0):
    """The counter for k rules: exact up to EXACT_RULES of them if all heads are on two tuples, estimated from samples of m else."""
    return CountedGain(space) if k <= EXACT_RULES and not any(space.unary_head(h) for h in space.heads) else SampledGain(space, m, seed)
