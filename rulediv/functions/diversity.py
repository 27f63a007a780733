"""Diversity of rule sets: attribute and predicate non-overlap (exact and by correlation), tuple coverage, Max-Min distance, and their sums.

A measure has value(rules), gain(rule, chosen) = value(chosen + rule) - value(chosen), a bound from above that costs little (for this and all later rounds), a least gain in any later round, and an upper bound for a rule's expansions. Scales are fixed for a run, so gains don't depend on the round but through the chosen rules."""

from __future__ import annotations

from typing import Protocol

from rulediv.plans.rules import Rule


class Diversity(Protocol):
    """What a user's own measure must offer."""

    def value(self, rules: list[Rule]) -> float: ...

    def gain(self, rule: Rule, chosen: list[Rule]) -> float: ...

    def upper_gain(self, rule: Rule, chosen: list[Rule]) -> float: ...

    def least_gain(self, rule: Rule, chosen: list[Rule]) -> float: ...

    def expansion_bound(self, rule: Rule, chosen: list[Rule]) -> float: ...


class _ByGain:
    def value(self, rules):
        return self.zero() + sum(self.gain(r, rules[:i]) for i, r in enumerate(rules))

    def zero(self):
        return 0.0

    def upper_gain(self, rule, chosen):
        """Overlap only grows with the chosen rules, and costs no more than its bound."""
        return self.gain(rule, chosen)

    def expansion_bound(self, rule, chosen):
        """Of non-overlap a longer rule has no more, so its own gain bounds it."""
        return self.gain(rule, chosen)


def covers(over: str):
    return (lambda r: r.attribute_cover) if over == "attr" else (lambda r: r.predicate_cover)


class NonOverlap(_ByGain):
    """Minus the number of repeated uses of attributes (or predicates); in [0, 1] as 1 + value / (k * longest). `printed` takes the wider lower bound that counts two attributes (or one) a predicate instead of those a rule has."""

    def __init__(self, over: str = "attr", k: int | None = None, longest: int | None = None, printed: bool = False):
        self.printed = (2 if over == "attr" else 1) if printed else 0
        self.cover, self.scale = covers(over), 1.0 / (k * longest) if k else 1.0
        self.base = 1.0 if k else 0.0

    def zero(self):
        return self.base

    def gain(self, rule, chosen):
        used = frozenset().union(*(self.cover(r) for r in chosen))
        return -self.scale * len(self.cover(rule) & used)

    def least_gain(self, rule, chosen):
        if self.printed:
            return -self.scale * self.printed * (len(rule.body) + 1)
        return -self.scale * len(self.cover(rule))


class ApproximateNonOverlap(_ByGain):
    """Overlap weighed by correlations in [0, 1] of attributes or predicates; an element's correlation with itself is 1. Defined on the order of selection."""

    def __init__(self, correlation: dict[tuple[str, str], float], over: str = "attr", scale: float = 1.0):
        self.cover, self.correlation, self.scale = covers(over), correlation, scale

    def between(self, a: str, b: str) -> float:
        return 1.0 if a == b else self.correlation.get((a, b), self.correlation.get((b, a), 0.0))

    def gain(self, rule, chosen):
        used = frozenset().union(*(self.cover(r) for r in chosen))
        return -self.scale * sum(self.between(a, b) for a in sorted(used) for b in sorted(self.cover(rule)))

    def least_gain(self, rule, chosen):
        everything = {a for pair in self.correlation for a in pair} | self.cover(rule)
        return -self.scale * sum(self.between(a, b) for a in sorted(everything) for b in sorted(self.cover(rule)))


class MaxMinDistance:
    """Least pairwise distance: Jaccard, or edit distance of 0/1 strings over all `universe` elements. With fewer than two rules it is the greatest possible, so that it never rises. `room`, the number of elements that an expansion can still add, tightens the bound of expansions: what a rule shares with a chosen one it keeps."""

    def __init__(self, over: str = "attr", kind: str = "jaccard", universe: int = 1, scaled: bool = True, room: int | None = None):
        self.room = room
        self.cover, self.kind = covers(over), kind
        self.top = 1.0 if kind == "jaccard" or scaled else float(universe)
        self.unit = universe if kind == "edit" and scaled else 1

    def distance(self, a: Rule, b: Rule) -> float:
        x, y = self.cover(a), self.cover(b)
        if self.kind == "edit":
            return len(x ^ y) / self.unit
        return 1.0 - len(x & y) / len(x | y)

    def value(self, rules):
        return min([self.top, *(self.distance(a, b) for i, a in enumerate(rules) for b in rules[:i])])

    def gain(self, rule, chosen):
        now = self.value(chosen)
        return min([now, *(self.distance(rule, b) for b in chosen)]) - now

    def upper_gain(self, rule, chosen):
        """0, whatever was gained before: the distance that a rule would keep may have been lost to others meanwhile."""
        return 0.0

    def least_gain(self, rule, chosen):
        return -self.value(chosen)

    def expansion_bound(self, rule, chosen):
        if self.room is None or not chosen:
            return 0.0
        own, now = self.cover(rule), self.value(chosen)
        far = []
        for b in chosen:
            x = self.cover(b)
            if self.kind == "edit":
                far.append((len(own ^ x) + self.room) / self.unit)
            else:
                far.append(1.0 - len(own & x) / (len(own | x) + self.room))
        return min(now, *far) - now


class TupleCoverage:
    """Share of `universe` pairs that the rules' supports cover together. `counter(rule, chosen)` counts what a rule adds: exactly, by inclusion and exclusion, or by sampling (see operators.coverage). Gains are remembered: an earlier gain bounds a later one from above."""

    def __init__(self, counter, universe: float):
        self.counter, self.universe, self.known, self.last = counter, float(universe), {}, {}

    def prefetch(self, rules, chosen):
        if hasattr(self.counter, "prefetch"):
            self.counter.prefetch(rules, chosen)

    def value(self, rules):
        return sum(self.gain(r, rules[:i]) for i, r in enumerate(rules))

    def gain(self, rule, chosen):
        key = (rule.rule_id, tuple(sorted(r.rule_id for r in chosen)))
        if key not in self.known:
            self.known[key] = self.counter(rule, chosen) / self.universe
        self.last[rule.rule_id] = self.known[key]
        return self.known[key]

    def upper_gain(self, rule, chosen):
        return self.last.get(rule.rule_id, 1.0)

    def least_gain(self, rule, chosen):
        return 0.0

    @property
    def cheap_bound(self) -> bool:
        """Whether expansions are bounded without counting the rule's own gain."""
        return hasattr(self.counter, "bound")

    def expansion_bound(self, rule, chosen):
        return self.counter.bound(rule) / self.universe if self.cheap_bound else self.gain(rule, chosen)


class Combined:
    """A weighed sum of measures; bounds add up like values."""

    def __init__(self, parts: list, weights: list[float] | None = None):
        self.parts, self.weights = parts, weights or [1.0 / len(parts)] * len(parts)

    @property
    def cheap_bound(self) -> bool:
        return all(getattr(p, "cheap_bound", True) for p in self.parts)

    def prefetch(self, rules, chosen):
        for p in self.parts:
            if hasattr(p, "prefetch"):
                p.prefetch(rules, chosen)

    def _sum(self, name, *args):
        return sum(w * getattr(p, name)(*args) for p, w in zip(self.parts, self.weights))

    def value(self, rules):
        return self._sum("value", rules)

    def gain(self, rule, chosen):
        return self._sum("gain", rule, chosen)

    def upper_gain(self, rule, chosen):
        return self._sum("upper_gain", rule, chosen)

    def least_gain(self, rule, chosen):
        return self._sum("least_gain", rule, chosen)

    def expansion_bound(self, rule, chosen):
        return self._sum("expansion_bound", rule, chosen)


class NoDiversity:
    def value(self, rules):
        return 0.0

    def gain(self, rule, chosen):
        return 0.0

    upper_gain = least_gain = expansion_bound = gain


def objective(rules: list[Rule], relevance, diversity, lam: float, k: int, scaled: bool = True) -> float:
    """lam times the sum of relevances (divided by k if scaled, which keeps it in [0, 1]) plus (1 - lam) times diversity."""
    total = sum(relevance(r) for r in rules) / (k if scaled else 1)
    return lam * total + (1 - lam) * diversity.value(rules)
