"""A space of rules over the pairs (t, s) of one relation's tuples, and the batched evaluation of many of them.

A choice is a predicate that a body may take: an equality of an attribute on both sides, a comparison of an attribute between them, constants that both sides or one must have, or a table of pairs, which holds the predictions of a model or the ends of a path over other relations. Heads are choices as well; the head of a rule may have constants on t alone, and then s is existential.

Rules are counted from `cells`, the relation grouped once by every attribute that some choice names, with numbers of rows, in jobs of many rules: cells are first rolled up to a few smaller cuboids, of which each serves many rules, and these to the keys of the rules. What reaches the driver is a number a rule."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from rulediv.operators import coded
from rulediv.plans.evaluate import WIDE, Relations, _count_part, _joined, holds, running_sum
from rulediv.plans.rules import Predicate, Rule, Term, cmp, const, eq


#: Cells of which a task has some; keys with no more groups than that need one task. Keys asked of one task. Cells of one value from which on it is no task's.
TASK_CELLS, TASK_KEYS, HOT_CELLS = 1 << 17, 64, 1 << 19

#: Attributes whose every subset is counted. Rows a value that an attribute of small groups has at most, on average.
AGREE_ATTRS, FINE = 12, 128
#: Rows up to which one task compares an attribute's pairs.
ONE_TASK = 1 << 12


@dataclass(frozen=True)
class Choice:
    """A predicate of the space; two for a constant on both sides; several, with atoms of more relations, for a path. `pairs` says that it is evaluated as a table of pairs."""

    name: str
    predicates: tuple[Predicate, ...]
    atoms: tuple[tuple[str, str], ...] = ()
    pairs: bool = False

    @property
    def attrs(self) -> set[str]:
        """Attributes of t and s."""
        return {t.attr for p in self.predicates for t in (p.left, p.right) if isinstance(t, Term) and t.var in "ts"}

    @property
    def unary(self) -> bool:
        return not self.pairs and all(p.unary for p in self.predicates)

    @property
    def op(self) -> str:
        """Of a choice between t and s: =, a comparison, or pairs."""
        return "pairs" if self.pairs else "" if self.unary else self.predicates[0].op


def equality(attr: str) -> Choice:
    return Choice(attr, (eq(attr),))


def comparison(attr: str, op: str) -> Choice:
    """t.attr op s.attr for one of <, <=, >, >=, <>."""
    return Choice(f"{attr}{op}", (cmp("t", attr, op, "s", attr),))


def constant(attr: str, op: str, value, sides: str = "ts") -> Choice:
    return Choice(f"{attr}{op}{value}" + ("" if sides == "ts" else f"@{sides}"), tuple(const(v, attr, op, value) for v in sides))


def similar(model: str, attr: str, other: str | None = None) -> Choice:
    """A model predicate; its table of pairs is the model of that name in the space's relations."""
    return Choice(f"{model}({attr})", (Predicate(Term("t", attr), f"model:{model}", Term("s", other or attr)),), pairs=True)


def path(name: str, atoms: dict[str, str], predicates: list[Predicate]) -> Choice:
    """A choice over more relations: predicates that link t and s through other variables."""
    return Choice(name, tuple(predicates), tuple(atoms.items()), True)


@dataclass(frozen=True)
class Signature:
    """What a set of choices asks of pairs. Rules share many signatures: a body of one is body and head of another."""

    keys: int = 0  # attributes that both sides share, as bits
    t: int = 0  # unary predicates that t needs
    s: int = 0
    order: tuple[str, str] | None = None  # an attribute and its comparison
    exists: bool = False  # counts tuples t that have a partner instead of pairs
    choices: frozenset[str] = frozenset()  # instead of all that: choices with a table of pairs, or that only a join can count


class RuleSpace:
    """relation: its name; frame: its rows with `tid`; choices in their order; heads: names of choices that may be consequences. `rels` has the relations and models that paths and model predicates need; paths become tables of pairs once, of a size that the user's data must allow, but not for rules that only ask whether t has a partner."""

    def __init__(self, relation: str, frame: DataFrame, choices: list[Choice], heads: list[str], pair_mode: str = "all", rels: Relations | None = None):
        self.relation, self.frame, self.choices, self.heads, self.pair_mode = relation, frame, choices, heads, pair_mode
        self.by_name = {c.name: c for c in choices}
        self.order = {c.name: i for i, c in enumerate(choices)}
        self.rels = Relations({**(rels.frames if rels else {}), relation: frame}, rels.models if rels else {})
        self._attrs = sorted({a for c in choices if not c.unary and not c.pairs for a in c.attrs})
        self._place = {a: i for i, a in enumerate(self._attrs)}
        found = {str(p.rename({"s": "t"})): p.rename({"s": "t"}) for c in choices if c.unary for p in c.predicates}
        self._unary = [found[k] for k in sorted(found)]
        self._bit = {str(p): i for i, p in enumerate(self._unary)}
        if max(len(self._attrs), len(self._unary), len(choices)) > 62:
            raise ValueError("a space holds at most 62 choices")
        self._cells, self._known, self._rows, self._sizes, self._evidence, self._reached, self._agreements, self._agreed, self.jobs = None, {}, None, None, {}, {}, None, None, 0

    def again(self, heads: list[str] | None = None) -> "RuleSpace":
        """The same space, perhaps with other heads, that has counted no rule yet; it shares the cells and the numbers of pairs by what they agree on."""
        out = RuleSpace(self.relation, self.frame, self.choices, heads or self.heads, self.pair_mode, self.rels)
        out._cells, out._rows, out._sizes, out._agreements, out._agreed = self._cells, self._rows, self._sizes, self._agreements, self._agreed
        return out

    def rule(self, body: tuple[str, ...], head: str) -> Rule:
        own = [self.by_name[n] for n in body]
        parts = tuple(p for c in own for p in c.predicates)
        first = self.by_name[head].predicates[0]
        used = {v for p in (*parts, first) for v in p.vars}
        atoms = [(v, self.relation) for v in "ts" if v in used] + [a for c in own for a in c.atoms]
        return Rule(tuple(dict.fromkeys(atoms)), parts, first, name="+".join(sorted(body)) + "->" + head, parts=(*body, head))

    def unary_head(self, head: str) -> bool:
        return self.by_name[head].unary

    @property
    def cells(self) -> DataFrame:
        """a0, a1, ...: the attributes' values; nulls: which of them are unknown; bits: which unary predicates hold; n: how many rows have all that."""
        if self._cells is None:
            columns = [F.col(a).alias(f"a{i}") for i, a in enumerate(self._attrs)]
            self._cells = self.frame.select(*columns, self._nulls().alias("nulls"), self._bits().alias("bits")).groupBy(*self._columns, "nulls", "bits").agg(F.count(F.lit(1)).alias("n")).cache()
        return self._cells

    @property
    def _columns(self) -> list[str]:
        return [f"a{i}" for i in range(len(self._attrs))]

    def _nulls(self):
        return sum((F.when(F.col(a).isNull(), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, a in enumerate(self._attrs)), F.lit(0).cast("long"))

    def _bits(self):
        return sum((F.when(holds(p, prefix=False), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, p in enumerate(self._unary)), F.lit(0).cast("long"))

    def rows(self) -> int:
        if self._rows is None:
            self._rows = self.frame.count()
        return self._rows

    def max_support(self) -> int:
        return max(1, self.rows() ** 2)

    def signature(self, names, exists: bool = False) -> Signature:
        own = [self.by_name[n] for n in names]
        orders = [c for c in own if c.op not in ("", "=", "pairs")]
        plain = all(c.op != "=" or (len(c.attrs) == 1 and len(c.predicates) == 1) for c in own) and all(len(c.attrs) == 1 for c in orders)
        if len(orders) > 1 or not plain or any(c.pairs for c in own):
            return Signature(choices=frozenset(names), exists=exists)
        keys = sum({1 << self._place[a] for c in own if c.op == "=" for a in c.attrs})
        side = lambda v: sum({1 << self._bit[str(p.rename({"s": "t"}))] for c in own if c.unary for p in c.predicates if p.left.var == v})
        return Signature(keys, side("t"), side("s"), (next(iter(orders[0].attrs)), orders[0].op) if orders else None, exists)

    def _wanted(self, node) -> tuple[Signature, Signature]:
        body, head = node
        exists = self.unary_head(head)
        return self.signature(body, exists), self.signature((*body, head), exists)

    def evaluate(self, nodes: list[tuple[tuple[str, ...], str]], chunk: int = 512) -> dict:
        """(body, head) -> (pairs that satisfy the body, pairs that satisfy the rule); of a head on t alone, tuples t instead of pairs. Only signatures that are not known yet are counted."""
        wanted = {node: self._wanted(node) for node in nodes}
        self._known |= self._from_agreements({sig for pair in wanted.values() for sig in pair} - set(self._known))
        todo = sorted({sig for pair in wanted.values() for sig in pair} - set(self._known), key=repr)
        plain = [x for x in todo if not x.choices and x.order is None]
        if plain:
            tasks, plain = self._coded(plain)
            if tasks is not None:
                self._remember(list(tasks[0]), tasks[1].groupBy("sig").agg(F.sum(F.col("x").cast(WIDE)).cast(WIDE).alias("pairs")))
        for at in range(0, len(plain), chunk):
            self._remember(plain[at : at + chunk], self._by_groups(plain[at : at + chunk]))
        for attr in sorted({x.order[0] for x in todo if x.order}):
            some = [x for x in todo if x.order and x.order[0] == attr]
            self._remember(some, self._by_order(some, attr))
        tables = {}
        for x in todo:
            if x.choices:
                first = next((c for c in sorted(x.choices) if self.by_name[c].pairs), None)
                tables.setdefault(first, []).append(x)
        for first, some in tables.items():
            if first is not None:
                asked = {x: ask for x in some if (ask := self._reaching(x, first)) is not None}
                for frame, bits in self._reach(first, [ask for ask, _ in asked.values()]) if asked else ():
                    part = [x for x in asked if asked[x][0] in bits]
                    self._remember(part, self._by_reach(frame, [(1 << bits[asked[x][0]], asked[x][1]) for x in part]))
                some = [x for x in some if x not in asked]
                if some:
                    self._remember(some, self._by_pairs(some, first))
            else:
                for x in some:
                    self._known[x] = self._by_join(x)
                    self.jobs += 1
        return {node: (self._known[x], self._known[y]) for node, (x, y) in wanted.items()}

    def _from_agreements(self, signatures: set[Signature]) -> dict[Signature, int]:
        """Numbers of pairs that share keys and nothing else is asked of, if `agreements` have been counted: without a job."""
        if self._agreements is None or self._agreements[0] is None or self.pair_mode != "all":
            return {}
        if self._agreed is None:
            self._agreed = list(self._agreements[0][0])
            for p in range(len(self._attrs)):
                for m in range(len(self._agreed)):
                    if not m >> p & 1:
                        self._agreed[m] += self._agreed[m | 1 << p]
        return {x: self._agreed[x.keys] for x in signatures if x == Signature(x.keys)}

    def _remember(self, signatures: list[Signature], counted: DataFrame) -> None:
        """Numbers of a job: (sig, pairs)."""
        found = {r["sig"]: int(r["pairs"] or 0) for r in counted.collect()}
        self.jobs += 1
        for i, x in enumerate(signatures):
            self._known[x] = found.get(i, 0)

    def _distinct(self, mask: int) -> float:
        """About how many values the attributes of a mask have together, and no more than there are rows."""
        if self._sizes is None:
            seen = self.cells.agg(F.sum("n").alias("rows"), *(F.approx_count_distinct(c).alias(c) for c in self._columns)).first()
            self._rows = int(seen["rows"] or 0)
            self._sizes = [seen[c] + 1 for c in self._columns]
        return min(float(self._rows), math.prod(s for i, s in enumerate(self._sizes) if mask >> i & 1) * 2.0 ** min(8, len(self._unary)))

    def _cuboids(self, masks: list[int]) -> tuple[list[int], dict[int, int]]:
        """Masks of cuboids from which several of the given masks are rolled up, and which cuboid each has; -1 where only the cells will do. A cuboid has at most an eighth of the relation's rows, so the many roll-ups read little, and the cells are read once a cuboid."""
        limit, bins, place = self.rows() / 8, [], {}
        for mask in sorted(masks, key=lambda m: (-m.bit_count(), m)):
            if self._distinct(mask) > limit:
                place[mask] = -1
                continue
            best = next((i for i, b in enumerate(bins) if b & mask == mask), None)
            if best is None:
                best = next((i for i, b in enumerate(bins) if self._distinct(b | mask) <= limit), None)
            if best is None:
                bins.append(mask)
                best = len(bins) - 1
            bins[best] |= mask
            place[mask] = best
        return bins, place

    def _coded(self, signatures: list[Signature], heads: list[int] | None = None, kind: str = "sums"):
        """Signatures, or rules of a body's signature and a head's attribute, that tasks count by codes, with the frame of their sums (`coded.sums`), or None without any; and those left: of an attribute with a hot value, or of columns that have no codes.

        Keys of few groups are counted from a cuboid in one task, all others from cells dealt by the key's attribute of most values. For `members` cells must have an id; asked for are those of cells without the first bit."""
        kinds = {f.name: f.dataType.typeName() for f in self.cells.schema.fields}
        places = lambda mask: tuple(i for i in range(len(self._attrs)) if mask >> i & 1)
        numbered, small, large, left = [], {}, {}, []
        for i, x in enumerate(signatures):
            head = -1 if heads is None else heads[i]
            mask = x.keys | (1 << head if head >= 0 else 0)
            if any(kinds[f"a{p}"] in ("array", "map", "struct", "variant", "binary") for p in places(mask)):
                left.append(i)
            elif self._distinct(mask) <= TASK_CELLS or not x.keys:
                small.setdefault(mask, []).append(i)
            else:
                large.setdefault(max(places(x.keys), key=lambda p: self._sizes[p]), []).append(i)
        bins = []
        for mask in sorted(small, key=lambda m: (-m.bit_count(), m)):
            fit = next((b for b in bins if self._distinct(b[0] | mask) <= TASK_CELLS), None)
            if fit is None:
                bins.append(fit := [0, []])
            fit[0] |= mask
            fit[1] += small[mask]
        jobs = [(None, mask, some) for mask, some in bins]
        for p, some in sorted(large.items()):
            mask = 0
            for i in some:
                mask |= signatures[i].keys | (1 << heads[i] if heads is not None else 0)
            jobs.append((p, mask, some))
        frames = []
        for p, mask, some in jobs:
            columns = [f"a{i}" for i in places(mask)]
            cells, more = self.cells, []
            if kind == "members":
                more = [F.collect_list(F.when(F.col("bits").bitwiseAND(F.lit(1)) == 0, F.col("id"))).alias("ids")]
            if more or len(columns) < len(self._attrs):
                cells = cells.groupBy(*columns, "bits").agg(F.sum("n").alias("n"), *more)
            carried = cells.columns if more else [*columns, "bits", "n"]
            if p is None:
                dealt, slice_ = cells.select(*carried).repartition(1), TASK_KEYS
            else:
                known = cells.where(F.col(f"a{p}").isNotNull())
                if self.rows() > HOT_CELLS and not known.groupBy(f"a{p}").agg(F.count(F.lit(1)).alias("cells")).where(F.col("cells") > HOT_CELLS).isEmpty():
                    left += some
                    continue
                dealt, slice_ = known.select(*carried).repartition(2 * math.ceil(self.rows() / TASK_CELLS), f"a{p}"), 2 * TASK_KEYS
            at = {place: j for j, place in enumerate(places(mask))}
            asks = []
            for i in sorted(some, key=lambda i: places(signatures[i].keys)):
                x = signatures[i]
                asks.append(coded.Ask(len(numbered), tuple(at[q] for q in places(x.keys)), at[heads[i]] if heads is not None else -1, x.t, x.s, x.exists))
                numbered.append(i)
            for first in range(0, len(asks), slice_):
                frames.append(coded.sums(dealt, columns, asks[first : first + slice_], self.pair_mode == "distinct", kind))
        if heads is not None:
            return numbered, (reduce(DataFrame.unionByName, frames) if frames else None), left
        counted = ([signatures[i] for i in numbered], reduce(DataFrame.unionByName, frames)) if frames else None
        return counted, [signatures[i] for i in left]

    def agreements(self) -> tuple[list[int], list[int]] | None:
        """How many pairs (t, s), a tuple with itself included, agree on just the attributes of each mask, all and those of tuples that both satisfy the first unary predicate; of a space whose binary choices are equalities. From the numbers of pairs that agree on at least those, which groups give. None beyond AGREE_ATTRS attributes or where some can't be counted by codes."""
        if self._agreements is None:
            self._agreements = (self._agree(),)
        return self._agreements[0]

    def _agree(self):
        places = range(len(self._attrs))
        if len(places) > AGREE_ATTRS or any(f.dataType.typeName() in ("array", "map", "struct", "variant", "binary") for f in self.cells.schema.fields):
            return None
        self._distinct(0)
        total = lambda name: F.sum(F.col(name).cast(WIDE)).cast(WIDE).alias(name)
        # Of attributes with small groups the pairs of a group are compared, by the first such attribute on which they agree.
        fine = [p for p in places if self.rows() <= FINE * self._sizes[p]]
        coarse = [p for p in places if p not in fine]
        every, clean = [0] * (1 << len(places)), [0] * (1 << len(places))
        parts, before = [], 0
        for p in fine:
            dealt = self.cells.where(F.col(f"a{p}").isNotNull()).repartition(2 * math.ceil(self.rows() / TASK_CELLS) + 4 if self.rows() > ONE_TASK else 1, f"a{p}")
            parts.append(coded.agreeing(dealt, self._columns, p, before))
            before |= 1 << p
        if parts:
            for row in reduce(DataFrame.unionByName, parts).groupBy("mask").agg(total("x"), total("y")).collect():
                every[row["mask"]], clean[row["mask"]] = int(row["x"]), int(row["y"])
            self.jobs += 1
        # All pairs by what they agree on of the other attributes; what is left of them agrees on these alone.
        masks = [sum(1 << p for i, p in enumerate(coarse) if m >> i & 1) for m in range(1 << len(coarse))]
        bits = (0, 1) if self._unary else (0,)
        wanted = [Signature(m, bit, bit) for bit in bits for m in masks[1:]]
        found = dict.fromkeys(wanted, 0)
        narrow = self._narrowed(coarse)
        counted, left = narrow._coded([narrow._moved(x, coarse) for x in wanted]) if coarse else (None, [])
        if counted and not left:
            known = {narrow._moved(x, coarse): x for x in wanted}
            for row in counted[1].groupBy("sig").agg(total("x")).collect():
                found[known[counted[0][row["sig"]]]] = int(row["x"])
            self.jobs += 1
        sizes = {r["bits"]: int(r["n"] or 0) for r in narrow.cells.groupBy("bits").agg(total("n")).collect()}
        narrow.cells.unpersist()
        if left:
            return None
        for bit, counts in ((0, every), (1, clean))[: len(bits)]:
            least = {m: found[Signature(m, bit, bit)] for m in masks[1:]} | {0: (sizes.get(1, 0) + (0 if bit else sizes.get(0, 0))) ** 2}
            for p in coarse:
                for m in masks:
                    if not m >> p & 1:
                        least[m] -= least[m | 1 << p]
            seen = dict.fromkeys(masks, 0)
            kept = sum(1 << p for p in coarse)
            for m, n in enumerate(counts):
                seen[m & kept] += n
            for m in masks:
                counts[m] += least[m] - seen[m]
        return every, clean

    def _narrowed(self, places: list[int]) -> "RuleSpace":
        """The space of equalities of some attributes alone, over its own cells: far fewer than this space's, where the others tell tuples apart. Of the unary predicates the cells have the first."""
        out = RuleSpace(self.relation, self.frame, [equality(self._attrs[p]) for p in places], [])
        cells = self.cells.groupBy(*(F.col(f"a{p}").alias(f"a{i}") for i, p in enumerate(places)), F.col("bits").bitwiseAND(F.lit(1)).alias("bits")).agg(F.sum("n").alias("n")).cache()
        # What is asked of rows is how many a task has to hold: cells here.
        out._cells, out._rows, out._sizes, out._unary = cells, cells.count(), [self._sizes[p] for p in places], self._unary[:1]
        return out

    def _moved(self, x: Signature, places: list[int]) -> Signature:
        """A signature over some attributes of another space, by their places here."""
        return Signature(sum(1 << i for i, p in enumerate(places) if x.keys >> p & 1), x.t, x.s)

    def choice_agreements(self) -> dict[int, int] | None:
        """`agreements` by masks of choices (`mask`), of a space of nothing but equalities of one attribute on both sides."""
        if any(c.pairs or c.op != "=" or len(c.attrs) != 1 or len(c.predicates) != 1 for c in self.choices) or len(self._attrs) != len(self.choices):
            return None
        counts = self.agreements()
        if counts is None:
            return None
        bits = {self._place[next(iter(c.attrs))]: 1 << self.order[c.name] for c in self.choices}
        return {sum(b for i, b in bits.items() if m >> i & 1): n for m, n in enumerate(counts[0]) if n}

    def _kept(self, mask, columns):
        """Columns of a mask, the others null."""
        return [F.when(F.shiftright(mask, i).bitwiseAND(F.lit(1)) == 1, F.col(c)).alias(c) for i, c in enumerate(columns)]

    def _rolled(self, signatures: list[Signature], extra: list[int] | None = None, fields: tuple = ()) -> DataFrame:
        """Cells or cuboids that have all a signature's keys, once for each signature: sig, mask, own fields of a signature, columns and n. `extra` are further attributes that a signature must see, which may be unknown."""
        spark = self.cells.sparkSession
        extra = extra or [0] * len(signatures)
        masks = [x.keys | e for x, e in zip(signatures, extra)]
        bins, place = self._cuboids(sorted(set(masks)))
        cuts = spark.createDataFrame([(i, b) for i, b in enumerate(bins)] or [(-2, 0)], "bin int, cut long")
        narrow = self.cells.crossJoin(F.broadcast(cuts)).where("bin >= 0").select("bin", *self._kept(F.col("cut"), self._columns), F.col("nulls").bitwiseAND(F.col("cut")).alias("nulls"), "bits", "n")
        cuboids = narrow.groupBy("bin", *self._columns, "nulls", "bits").agg(F.sum("n").alias("n"))
        table = spark.createDataFrame([(place[m], i, x.keys, m, x.t, x.s, x.exists) for i, (x, m) in enumerate(zip(signatures, masks))], "bin int, sig int, keys long, mask long, t long, s long, ex boolean")
        whole = self.cells.withColumn("bin", F.lit(-1))
        parts = [x for x, used in ((cuboids, bins), (whole, -1 in place.values())) if used]
        source = parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])
        return source.join(F.broadcast(table), "bin").where(F.col("keys").bitwiseAND(F.col("nulls")) == 0)

    def _sided(self, rolled: DataFrame, keys: list) -> DataFrame:
        """Numbers of rows that can be t, s and both, by signature and keys."""
        has = lambda v: F.col("bits").bitwiseAND(F.col(v)) == F.col(v)
        rows = rolled.where(has("t") | has("s"))
        total = lambda c: F.coalesce(F.sum(F.when(c, F.col("n"))), F.lit(0)).cast(WIDE)
        return rows.groupBy("sig", "ex", *keys).agg(total(has("t")).alias("n_t"), total(has("s")).alias("n_s"), total(has("t") & has("s")).alias("n_both"))

    def _paired(self, matches, self_match):
        """Pairs, or tuples t with a partner, of a group whose every t has so many matches, one of them perhaps itself. A tuple may be its own partner in any mode; only pairs of a tuple with itself can be left out."""
        pairs = F.col("n_t") * matches
        if self.pair_mode == "distinct":
            pairs = pairs - F.when(self_match, F.col("n_both")).otherwise(F.lit(0).cast(WIDE))
        return F.when(F.col("ex"), F.when(matches > 0, F.col("n_t")).otherwise(F.lit(0).cast(WIDE))).otherwise(pairs).cast(WIDE)

    def _by_groups(self, signatures: list[Signature]) -> DataFrame:
        sums = self._sided(self._rolled(signatures), self._kept(F.col("mask"), self._columns))
        return sums.groupBy("sig").agg(F.sum(self._paired(F.col("n_s"), F.lit(True))).cast(WIDE).alias("pairs"))

    def _by_order(self, signatures: list[Signature], attr: str) -> DataFrame:
        """With a comparison of one attribute: rows of s up to each value within a key, by running sums."""
        at = self._place[attr]
        rolled = self._rolled(signatures, [1 << at] * len(signatures)).where(F.col("nulls").bitwiseAND(F.lit(1 << at)) == 0)
        sums = self._sided(rolled, [*self._kept(F.col("keys"), self._columns), F.col(f"a{at}").alias("value")])
        keys = ["sig", "ex", *self._columns]
        # Unused columns are null in all rows of a signature.
        upto = running_sum(sums, keys, "value", "n_s", "upto")
        totals = sums.groupBy(*keys).agg(F.sum("n_s").cast(WIDE).alias("total"))
        same = lambda a, b: a.eqNullSafe(b)
        renamed = totals.select(*(F.col(c).alias(f"k_{c}") for c in keys), "total")
        on = None
        for c in keys:
            on = same(F.col(c), F.col(f"k_{c}")) if on is None else on & same(F.col(c), F.col(f"k_{c}"))
        both = upto.join(renamed, on)
        ops = self.cells.sparkSession.createDataFrame([(i, x.order[1]) for i, x in enumerate(signatures)], "sig int, op string")
        whole, upto_, own = F.col("total"), F.col("upto"), F.col("n_s")
        matches = F.when(F.col("op") == "<", whole - upto_).when(F.col("op") == "<=", whole - upto_ + own).when(F.col("op") == ">", upto_ - own).when(F.col("op") == ">=", upto_).otherwise(whole - own)
        counted = both.join(F.broadcast(ops), "sig").withColumn("matches", matches.cast(WIDE))
        return counted.groupBy("sig").agg(F.sum(self._paired(F.col("matches"), F.col("op").isin("<=", ">="))).cast(WIDE).alias("pairs"))

    def pair_table(self, name: str) -> DataFrame:
        """Distinct (tid_t, tid_s) of a choice with a table of pairs."""
        c = self.by_name[name]
        atoms = (("t", self.relation), ("s", self.relation), *c.atoms)
        joined = _joined(self.rels, Rule(atoms, c.predicates, cmp("t", "tid", "<>", "s", "tid")), list(c.predicates))
        return joined.select(F.col("t__tid").alias("tid_t"), F.col("s__tid").alias("tid_s")).distinct()

    def evidence(self, name: str) -> DataFrame:
        """(tid_t, tid_s, m) of a table of pairs: m has a bit for each choice that holds on a pair."""
        if name not in self._evidence:
            used = sorted({t.attr for c in self.choices if not c.pairs for p in c.predicates for t in (p.left, p.right) if isinstance(t, Term)} - {"tid"})
            side = lambda v: self.frame.select(F.col("tid").alias(f"tid_{v}"), *(F.col(a).alias(f"{v}__{a}") for a in used))
            met = self.pair_table(name).join(side("t"), "tid_t").join(side("s"), "tid_s")
            bits = []
            for i, c in enumerate(self.choices):
                if c.pairs and c.name != name:
                    met = met.join(self.pair_table(c.name).withColumn(f"has{i}", F.lit(True)), ["tid_t", "tid_s"], "left")
                    condition = F.col(f"has{i}").isNotNull()
                elif c.pairs:
                    condition = F.lit(True)
                else:
                    condition = F.lit(True)
                    for p in c.predicates:
                        condition = condition & holds(p)
                bits.append(F.when(condition, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
            self._evidence[name] = met.select("tid_t", "tid_s", sum(bits, F.lit(0).cast("long")).alias("m")).cache()
        return self._evidence[name]

    def _reaching(self, x: Signature, name: str) -> tuple[tuple[int, int], int] | None:
        """Of a signature that asks whether t has a partner by a path: the keys that both share with what s needs, and what t needs. None where pairs have to be made: other tables of pairs, comparisons, or a path that equalities don't cut."""
        if not x.exists or any(self.by_name[c].pairs for c in x.choices - {name}) or self._cut(name) is None:
            return None
        rest = self.signature(x.choices - {name}, True)
        return None if rest.choices or rest.order else ((rest.keys, rest.s), rest.t)

    def _cut(self, name: str):
        """(predicates of t's side, of s's side, terms of the one, of the other): a path as two joins whose ends meet where the terms are equal, with few variables on a side; None if equalities alone don't link two such sides."""
        c = self.by_name[name]
        if any(isinstance(t, Term) and t.attr == "tid" for p in c.predicates for t in (p.left, p.right)):
            return None
        others, found = [v for v, _ in c.atoms], []

        def linked(own: set[str], start: str) -> bool:
            seen, more = set(), {start}
            while more:
                seen |= more
                more = {v for p in c.predicates if p.vars <= own and p.vars & seen for v in p.vars} - seen
            return seen == own

        for m in range(1 << len(others)):
            t = {"t"} | {v for i, v in enumerate(others) if m >> i & 1}
            s = {"s"} | set(others) - t
            across = [p for p in c.predicates if p.vars & t and p.vars & s]
            if across and all(p.op == "=" for p in across) and linked(t, "t") and linked(s, "s"):
                terms = [(p.left, p.right) if p.left.var in t else (p.right, p.left) for p in across]
                own = tuple([p for p in c.predicates if p.vars <= side] for side in (t, s))
                found.append((max(len(t), len(s)), m, (*own, *([x[i] for x in terms] for i in (0, 1)))))
        return min(found, key=lambda x: x[:2])[2] if found else None

    def _ends(self, name: str) -> DataFrame:
        """Both ends of a path: k0, k1, ... by which they meet, tid, the attributes and bits of its tuple, and whether it is an end of t or of s; of both, if the sides are alike."""
        c = self.by_name[name]
        own_t, own_s, terms_t, terms_s = self._cut(name)
        tuples = F.struct("tid", *(F.col(a).alias(f"a{i}") for i, a in enumerate(self._attrs)), self._bits().alias("bits"))
        rels = Relations({**self.rels.frames, self.relation: self.frame.withColumn("tid", tuples)}, self.rels.models)

        def side(v, own, terms, is_t, is_s):
            # A term equals itself where it is known.
            own = [*own, *(Predicate(x, "=", x) for x in terms)]
            used = {v} | {x for p in own for x in p.vars}
            joined = _joined(rels, Rule(tuple(a for a in ((v, self.relation), *c.atoms) if a[0] in used), tuple(own), const(v, "tid", "=", 0)), own)
            return joined.select(*(F.col(f"{x.var}__{x.attr}").alias(f"k{i}") for i, x in enumerate(terms)), F.col(f"{v}__tid.*"), F.lit(is_t).alias("is_t"), F.lit(is_s).alias("is_s"))

        of = dict(c.atoms)
        vars_t, vars_s = ([v] + [x for x in of if any(x in p.vars for p in own) or any(x == y.var for y in terms)] for v, own, terms in (("t", own_t, terms_t), ("s", own_s, terms_s)))
        names = dict(zip(vars_t, vars_s))
        alike = len(vars_t) == len(vars_s) and [of.get(v) for v in vars_t] == [of.get(v) for v in vars_s]
        renamed = lambda predicates: {str(p.rename(names)) for p in predicates}
        if alike and renamed(own_t) == {str(p) for p in own_s} and [Term(names[x.var], x.attr) for x in terms_t] == terms_s:
            return side("t", own_t, terms_t, True, True)
        return side("t", own_t, terms_t, True, False).unionByName(side("s", own_s, terms_s, False, True))

    def _reach(self, name: str, asks: list[tuple[int, int]]) -> list[tuple[DataFrame, dict]]:
        """For each (keys, what s needs) whether a tuple t has a partner by the path that shares the keys and has what is needed: frames (tid, bits, o), one row for each t that is an end, and which bit of o is which ask. No pair is made: ends are exchanged by what they meet by, and each learns what the ends s of its group offer."""
        frames = self._reached.setdefault(name, [])
        new = sorted(set(asks) - {a for _, bits in frames for a in bits})
        for at in range(0, len(new), 62):
            some, reached = new[at : at + 62], F.lit(0).cast("long")
            ends = self._ends(name)
            meet = [c for c in ends.columns if c[0] == "k"]
            for keys in sorted({k for k, _ in some}):
                columns = [c for i, c in enumerate(self._columns) if keys >> i & 1]
                known = reduce(lambda a, b: a & b, (F.col(c).isNotNull() for c in columns), F.col("is_s"))
                offers = [F.when(known & (F.col("bits").bitwiseAND(F.lit(s)) == s), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, (k, s) in enumerate(some) if k == keys]
                reached = reached.bitwiseOR(F.bit_or(sum(offers, F.lit(0).cast("long"))).over(Window.partitionBy(*meet, *columns)))
            used = [c for i, c in enumerate(self._columns) if any(k >> i & 1 for k, _ in some)]
            met = ends.select(*meet, *used, "tid", "bits", "is_t", "is_s").repartition(*meet).withColumn("o", reached).where("is_t")
            frame = met.groupBy("tid").agg(F.bit_or("o").alias("o"), F.first("bits").alias("bits")).cache()
            frames.append((frame, {ask: i for i, ask in enumerate(some)}))
        return [(frame, bits) for frame, bits in frames if set(bits) & set(asks)]

    def forget(self) -> None:
        """Gives back what is kept of cells, tables of pairs and ends of paths."""
        for frame in (*([self._cells] if self._cells is not None else []), *self._evidence.values(), *(f for frames in self._reached.values() for f, _ in frames)):
            frame.unpersist()
        self._cells, self._evidence, self._reached = None, {}, {}

    def _by_reach(self, frame: DataFrame, asked: list[tuple[int, int]]) -> DataFrame:
        """Numbers of tuples t by what they reach and need themselves."""
        table = self.frame.sparkSession.createDataFrame([(i, one, t) for i, (one, t) in enumerate(asked)], "sig int, one long, t long")
        has = lambda c, v: F.col(c).bitwiseAND(F.col(v)) == F.col(v)
        met = frame.groupBy("o", "bits").agg(F.count(F.lit(1)).alias("n")).crossJoin(F.broadcast(table)).where(has("o", "one") & has("bits", "t"))
        return met.groupBy("sig").agg(F.sum("n").cast(WIDE).alias("pairs"))

    def mask(self, names) -> int:
        return sum(1 << self.order[n] for n in set(names))

    def _by_pairs(self, signatures: list[Signature], first: str) -> DataFrame:
        table = self.cells.sparkSession.createDataFrame([(i, self.mask(x.choices), x.exists) for i, x in enumerate(signatures)], "sig int, need long, ex boolean")
        met = self.evidence(first).crossJoin(F.broadcast(table)).where(F.col("m").bitwiseAND(F.col("need")) == F.col("need"))
        if self.pair_mode == "distinct":
            met = met.where("ex OR tid_t <> tid_s")
        by_tuple = met.groupBy("sig", "ex", "tid_t").agg(F.count(F.lit(1)).alias("c"))
        return by_tuple.groupBy("sig").agg(F.sum(F.when(F.col("ex"), 1).otherwise(F.col("c"))).cast(WIDE).alias("pairs"))

    def _by_join(self, x: Signature) -> int:
        """What neither groups nor tables count: several comparisons, by a join on the equalities."""
        names = sorted(x.choices, key=self.order.__getitem__)
        parts = tuple(p for n in names for p in self.by_name[n].predicates)
        head = const("t", "tid", "=", 0) if x.exists else cmp("t", "tid", "<>", "s", "tid")
        r = Rule((("t", self.relation), ("s", self.relation)), parts, head)
        if x.exists or self.pair_mode == "distinct":
            joined = _joined(self.rels, r, list(parts))
            if self.pair_mode == "distinct" and not x.exists:
                joined = joined.where("t__tid <> s__tid")
            return joined.select("t__tid").distinct().count() if x.exists else joined.count()
        return int(_count_part(self.rels, r, "body").first()["n"])

    def errors(self, nodes: list[tuple[tuple[str, ...], str]], chunk: int = 512) -> dict:
        """(body, head) -> (violating pairs, tuples in a violation, tuples to delete until the rule holds), G1 to G3, of rules with an equality head whose body is the same for t and s; of others with a unary head all three are the violating tuples. From groups alone, in jobs of many rules."""
        out, rest = {}, []
        for node in nodes:
            x = self.signature(node[0])
            if self.unary_head(node[1]):
                a, b = self.evaluate([node])[node]
                out[node] = (a - b,) * 3
            elif x.choices or x.order or x.t != x.s or self.by_name[node[1]].op != "=":
                raise ValueError(f"{node} has no errors by groups")
            else:
                rest.append(node)
        if rest:
            numbered, frame, left = self._coded([self.signature(b) for b, _ in rest], [self._place[next(iter(self.by_name[h].attrs))] for _, h in rest])
            if frame is not None:
                summed = frame.groupBy("sig").agg(*(F.sum(F.col(c).cast(WIDE)).cast(WIDE).alias(c) for c in "xyz"))
                found = {r["sig"]: tuple(int(r[c] or 0) for c in "xyz") for r in summed.collect()}
                self.jobs += 1
                out |= {rest[i]: found.get(j, (0, 0, 0)) for j, i in enumerate(numbered)}
            rest = [rest[i] for i in left]
        for at in range(0, len(rest), chunk):
            part = rest[at : at + chunk]
            heads = [1 << self._place[next(iter(self.by_name[h].attrs))] for _, h in part]
            rolled = self._rolled([self.signature(b) for b, _ in part], heads).where(F.col("bits").bitwiseAND(F.col("t")) == F.col("t"))
            known = F.col("nulls").bitwiseAND(F.col("mask").bitwiseXOR(F.col("keys"))) == 0
            # A head that is a key as well never differs.
            classes = rolled.groupBy("sig", "keys", *self._kept(F.col("mask"), self._columns), known.alias("known")).agg(F.sum("n").cast(WIDE).alias("n"))
            live = F.when(F.col("known"), F.col("n")).otherwise(F.lit(0).cast(WIDE))
            groups = classes.groupBy("sig", *self._kept(F.col("keys"), self._columns)).agg(F.sum("n").alias("n"), F.sum(live * live).alias("same"), F.max(live).alias("top"))
            whole = F.col("n") * F.col("n")
            sums = groups.groupBy("sig").agg(F.sum(whole - F.col("same")).alias("g1"), F.sum(F.when(F.col("same") < whole, F.col("n"))).alias("g2"), F.sum(F.col("n") - F.col("top")).alias("g3"))
            found = {r["sig"]: tuple(int(r[g] or 0) for g in ("g1", "g2", "g3")) for r in sums.collect()}
            self.jobs += 1
            out |= {node: found.get(i, (0, 0, 0)) for i, node in enumerate(part)}
        return out

    def covered_tuples(self, rule: Rule) -> DataFrame:
        """(tid) of the tuples t that a rule with a unary head covers: a semi-join with what s offers, never a join of pairs."""
        x = self.signature(rule.parts, True)
        if x.choices:
            first = next((c for c in sorted(x.choices) if self.by_name[c].pairs), None)
            if first is not None and (ask := self._reaching(x, first)) is not None:
                frame, bits = self._reach(first, [ask[0]])[0]
                one, t = 1 << bits[ask[0]], ask[1]
                return frame.where((F.col("o").bitwiseAND(F.lit(one)) == one) & (F.col("bits").bitwiseAND(F.lit(t)) == t)).select("tid")
            if first is not None:
                need = self.mask(x.choices)
                return self.evidence(first).where(F.col("m").bitwiseAND(F.lit(need)) == need).select(F.col("tid_t").alias("tid")).distinct()
            parts = tuple(p for n in rule.parts for p in self.by_name[n].predicates)
            return _joined(self.rels, Rule((("t", self.relation), ("s", self.relation)), parts, const("t", "tid", "=", 0)), list(parts)).select(F.col("t__tid").alias("tid")).distinct()
        keys = [a for i, a in enumerate(self._attrs) if x.keys >> i & 1]
        rows = self.frame.withColumn("_bits", self._bits()).where(" AND ".join([f"`{a}` IS NOT NULL" for a in keys]) or "true")
        t = rows.where(F.col("_bits").bitwiseAND(F.lit(x.t)) == x.t)
        s = rows.where(F.col("_bits").bitwiseAND(F.lit(x.s)) == x.s)
        if x.order is None:
            offers = s.groupBy(*keys).agg(F.count(F.lit(1)).alias("_n")).where("_n > 0")
            return (t.join(offers, keys, "left_semi") if keys else t.crossJoin(F.broadcast(offers))).select("tid")
        attr, op = x.order
        ends = s.groupBy(*keys).agg(F.min(attr).alias("_low"), F.max(attr).alias("_high"))
        met = t.join(ends, keys) if keys else t.crossJoin(F.broadcast(ends))
        reach = {"<": f"`{attr}` < _high", "<=": f"`{attr}` <= _high", ">": f"`{attr}` > _low", ">=": f"`{attr}` >= _low", "<>": f"`{attr}` <> _low OR `{attr}` <> _high"}[op]
        return met.where(reach).select("tid")

    def children(self, body: tuple[str, ...], head: str):
        """The body with one more choice, later in the order than all it has, that doesn't imply the head by itself."""
        last = max((self.order[n] for n in body), default=-1)
        for c in self.choices[last + 1 :]:
            if c.name != head and not self._trivial(c, self.by_name[head]):
                yield (*body, c.name)

    def _trivial(self, c: Choice, head: Choice) -> bool:
        """Whether a choice decides the head's attribute: the same attribute of t compared with s or with a constant for a head on t; a constant on both sides for an equality."""
        if not c.attrs & head.attrs or c.pairs:
            return False
        if head.unary:
            return not c.unary or any(p.left.var == "t" for p in c.predicates)
        return (c.unary and len(c.predicates) == 2 and c.predicates[0].op == "=") or (head.op != "=" and c.op == "=")
