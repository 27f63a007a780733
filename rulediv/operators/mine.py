"""Miners over a rule space: round-greedy for relevant and diverse rules, exhaustive, relevance-only, and variants."""

from __future__ import annotations

import heapq
import itertools
import json
import random
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from rulediv.functions.diversity import NoDiversity, objective
from rulediv.operators.space import RuleSpace
from rulediv.plans.rules import Rule

EPS = 1e-12
ALL_BOUNDS = frozenset({"dominance", "lazy", "expansion", "across", "early"})


@dataclass(frozen=True)
class Found:
    """A rule with its counts."""

    rule: Rule
    body: tuple[str, ...]
    head: str
    spset_x: int
    spset_rule: int
    unary: bool = False  # the head is on one variable: sets are of tuples, and support is the square

    @classmethod
    def of(cls, space: RuleSpace, node: tuple, counts: tuple[int, int]) -> "Found":
        return cls(space.rule(*node), *node, *counts, space.unary_head(node[1]))

    @property
    def supp(self) -> int:
        return self.spset_rule**2 if self.unary else self.spset_rule

    @property
    def conf(self) -> float | None:
        return self.spset_rule / self.spset_x if self.spset_x else None

    @property
    def key(self):
        return len(self.body), self.rule.rule_id


class SupportConfidence:
    """Relevance as the mean of normalised support and confidence. A bound for longer rules: own support, confidence 1."""

    def __init__(self, max_support: int):
        self.max_support = max_support

    def __call__(self, f: Found) -> float:
        return (f.supp / self.max_support + (f.conf or 0.0)) / 2

    def bound(self, f: Found) -> float:
        return (f.supp / self.max_support + 1.0) / 2


class WithModel:
    """Weighed sum of an objective measure and a learned score in [0, 1] of rules; the model's learned bound holds for longer rules."""

    def __init__(self, base, score, top: float = 1.0, weight: float = 0.5):
        self.base, self.score, self.top, self.weight = base, score, top, weight

    def __call__(self, f):
        return self.weight * self.base(f) + (1 - self.weight) * self.score(f.rule)

    def bound(self, f):
        return self.weight * self.base.bound(f) + (1 - self.weight) * self.top


class ErrorCounts:
    """Relevance by the errors that rules find in clean data, as ranks in [0, 1]: what a learned model is trained to follow, without one. `errors` by rule id; unknown rules score 0."""

    def __init__(self, errors: dict[str, int]):
        ranked = sorted(set(errors.values()))
        self.scores = {r: (ranked.index(e) + 1) / len(ranked) for r, e in errors.items()}

    def __call__(self, f):
        return self.scores.get(f.rule.rule_id, 0.0)

    def bound(self, f):
        return 1.0


class SatisfyingShare:
    """Relevance by the largest part of the relation on which a rule holds: rows less the tuples to delete, over rows (`space.errors` counts them in batches)."""

    def __init__(self, space: RuleSpace):
        self.space, self.known = space, {}

    def prefetch(self, nodes: list[tuple]) -> None:
        fresh = [n for n in nodes if n not in self.known]
        self.known |= {n: 1 - e[2] / max(1, self.space.rows()) for n, e in self.space.errors(fresh).items()} if fresh else {}

    def __call__(self, f):
        self.prefetch([(f.body, f.head)])
        return self.known[(f.body, f.head)]

    def bound(self, f):
        return 1.0


class NoRelevance:
    def __call__(self, f):
        return 0.0

    def bound(self, f):
        return 0.0


@dataclass
class MiningResult:
    rules: list[Found]
    value: float
    status: str
    stats: dict
    trace: list[tuple] = field(default_factory=list)

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(i + 1, f.rule.rule_id, len(f.body), int(f.spset_x), int(f.supp), round(f.conf or 0.0, 6)) for i, f in enumerate(self.rules)]
        return spark.createDataFrame(rows, "rank int, rule_id string, len int, spset_x long, supp long, conf double")

    def trace_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace, "round int, rule_id string, rel double, gain double, score double, queue string, reason string")


class Boundary:
    """The search boundary: valid rules found (past), rules that need no more thought (removed), and nodes that wait for the next round (waiting)."""

    def __init__(self, roots):
        self.past: dict[tuple, Found] = {}
        self.removed: set[tuple] = set()
        self.waiting: set[tuple] = set(roots)
        self.seen: set[tuple] = set(roots)
        self._sets: dict[str, list[frozenset]] = {}

    def close(self, node: tuple) -> None:
        """Longer rules of the same head than this one are dominated from now on."""
        self._sets.setdefault(node[1], []).append(frozenset(node[0]))

    def dominated(self, node: tuple) -> bool:
        own = frozenset(node[0])
        return any(s < own for s in self._sets.get(node[1], ()))

    def to_json(self) -> str:
        return json.dumps({"past": [list(map(list, (f.body,))) + [f.head, f.spset_x, f.spset_rule] for f in self.past.values()], "removed": [[list(b), h] for b, h in sorted(self.removed)], "waiting": [[list(b), h] for b, h in sorted(self.waiting)], "seen": [[list(b), h] for b, h in sorted(self.seen)]})

    @classmethod
    def from_json(cls, text: str, space: RuleSpace) -> "Boundary":
        data = json.loads(text)
        out = cls([(tuple(b), h) for b, h in data["waiting"]])
        out.seen = {(tuple(b), h) for b, h in data["seen"]}
        out.removed = {(tuple(b), h) for b, h in data["removed"]}
        for body, head, x, n in data["past"]:
            node = (tuple(body), head)
            out.past[node] = Found.of(space, node, (x, n))
            out.close(node)
        for node in out.removed:
            out.close(node)
        return out


def mine_topk_diverse(space: RuleSpace, k: int, sigma: int, eta: float, lam: float = 1 / 3, relevance=None, diversity=None, max_len: int = 3, prune=ALL_BOUNDS, scaled: bool = True, boundary: Boundary | None = None, chosen: list[Found] | None = None, batch: int | None = None) -> MiningResult:
    """k greedy rounds over one search boundary; each round adds the valid rule with the largest marginal objective, ties by length and then by name.

    A node is a body and a head. A round evaluates nodes level by level, all of a level in one job, and replays them in a fixed order, so results don't depend on how many are evaluated together. Every node is counted and expanded at most once over all rounds. Bounds, each of which `prune` can leave out, only drop or delay what cannot be chosen."""
    relevance, diversity = relevance or SupportConfidence(space.max_support()), diversity or NoDiversity()
    unit = 1.0 / k if scaled else 1.0
    state = boundary or Boundary([((), h) for h in space.heads])
    chosen = list(chosen or [])
    counters = {"evaluated": 0, "dominated": 0, "infrequent": 0, "deferred": 0, "lazy_skips": 0, "gains": 0, "expanded": 0, "removed_across": 0}
    trace, relevances = [], {}
    counted: dict[tuple, Found] = {}

    def rel(f: Found) -> float:
        if f.rule.rule_id not in relevances:
            relevances[f.rule.rule_id] = relevance(f)
        return relevances[f.rule.rule_id]

    def rules() -> list[Rule]:
        return [f.rule for f in chosen]

    def better(score, f, best):
        return best is None or score > best[0] + EPS or (abs(score - best[0]) <= EPS and f.key < best[1].key)

    while len(chosen) < k:
        turn, best = len(chosen) + 1, None
        picked = {(f.body, f.head) for f in chosen}

        def consider(f: Found, best):
            """The better of the best so far and this rule; its diversity is computed only if the bound lets it win."""
            bound = lam * unit * rel(f) + (1 - lam) * diversity.upper_gain(f.rule, rules())
            if "lazy" in prune and best is not None and bound < best[0] - EPS:
                counters["lazy_skips"] += 1
                return best
            gain = diversity.gain(f.rule, rules())
            counters["gains"] += 1
            score = lam * unit * rel(f) + (1 - lam) * gain
            trace.append((turn, f.rule.rule_id, float(rel(f)), float(gain), float(score), "past", "scored"))
            return (score, f) if better(score, f, best) else best

        ahead, cheap = getattr(diversity, "prefetch", lambda rules, chosen: None), getattr(diversity, "cheap_bound", False)
        ahead([f.rule for node, f in state.past.items() if node not in picked], rules())
        for node, f in sorted(state.past.items(), key=lambda x: x[1].key):
            if node not in picked:
                best = consider(f, best)
        queue, delayed = {}, set()
        for node in state.waiting:
            queue.setdefault(len(node[0]), set()).add(node)
        state.waiting = set()
        while queue:
            level = min(queue)
            nodes = sorted(queue.pop(level), key=lambda n: ([space.order[x] for x in n[0]], n[1]))
            live = []
            for node in nodes:
                if "dominance" in prune and state.dominated(node):
                    counters["dominated"] += 1
                elif "dominance" in prune and any(d[1] == node[1] and set(d[0]) < set(node[0]) for d in delayed):
                    delayed.add(node)
                    counters["deferred"] += 1
                else:
                    live.append(node)
            size = batch or len(live) or 1
            for at in range(0, len(live), size):
                group = [n for n in live[at : at + size]]
                fresh = [n for n in group if n not in counted and n[0]]
                for node, counts in space.evaluate(fresh).items():
                    counted[node] = Found.of(space, node, counts)
                    counters["evaluated"] += 1
                known = [counted[n] for n in group if n[0] and counted[n].supp >= sigma]
                ahead([f.rule for f in known if not cheap or (f.conf is not None and f.conf >= eta - EPS)], rules())
                for node in group:
                    if not node[0]:
                        best_bound = None  # a root has no body yet: always expanded
                    else:
                        f = counted[node]
                        if f.supp < sigma:
                            counters["infrequent"] += 1
                            state.removed.add(node)
                            state.close(node)
                            trace.append((turn, f.rule.rule_id, 0.0, 0.0, 0.0, "removed", "infrequent"))
                            continue
                        if f.conf is not None and f.conf >= eta - EPS:
                            state.past[node] = f
                            state.close(node)
                            best = consider(f, best)
                            continue
                        best_bound = lam * unit * relevance.bound(f) + (1 - lam) * diversity.expansion_bound(f.rule, rules())
                    if len(node[0]) >= max_len:
                        continue
                    if "expansion" in prune and best is not None and best_bound is not None and best_bound < best[0] - EPS:
                        delayed.add(node)
                        counters["deferred"] += 1
                        trace.append((turn, counted[node].rule.rule_id, 0.0, 0.0, float(best_bound), "waiting", "bound"))
                        continue
                    counters["expanded"] += 1
                    for body in space.children(*node):
                        child = (body, node[1])
                        if child not in state.seen:
                            state.seen.add(child)
                            queue.setdefault(len(body), set()).add(child)
        state.waiting = delayed
        if best is None:
            break
        chosen.append(best[1])
        if "across" in prune and len(chosen) < k:
            counters["removed_across"] += _remove_across(state, chosen, k, lam, unit, rel, relevance, diversity, counted)
    value = objective([f.rule for f in chosen], lambda r: relevances[r.rule_id] if r.rule_id in relevances else relevance(next(f for f in chosen if f.rule is r)), diversity, lam, k, scaled)
    result = MiningResult(chosen, value, "complete" if len(chosen) == k else "exhausted", {**counters, "jobs": space.jobs}, trace)
    result.boundary = state
    return result


def _remove_across(state, chosen, k, lam, unit, rel, relevance, diversity, counted) -> int:
    """Drop what cannot be among the rules still to choose: rules and waiting nodes whose upper bound is below the i-th best lower bound of open rules, i being the rules still to choose. The i best never drop themselves; with fewer than i open rules nothing drops."""
    picked, rules = {(f.body, f.head) for f in chosen}, [f.rule for f in chosen]
    left = k - len(chosen)
    open_ = [(node, f) for node, f in state.past.items() if node not in picked]
    if len(open_) < left:
        return 0
    lower = sorted((lam * unit * rel(f) + (1 - lam) * diversity.least_gain(f.rule, rules) for _, f in open_), reverse=True)[left - 1]
    gone = 0
    for node, f in open_:
        upper = lam * unit * rel(f) + (1 - lam) * diversity.upper_gain(f.rule, rules)
        if upper < lower - EPS:
            del state.past[node]
            state.removed.add(node)
            gone += 1
    for node in [n for n in state.waiting if n in counted]:
        upper = lam * unit * relevance.bound(counted[node]) + (1 - lam) * diversity.expansion_bound(counted[node].rule, rules)
        if upper < lower - EPS:
            state.waiting.discard(node)
            state.removed.add(node)
            state.close(node)
            gone += 1
    return gone


def mine_all_rules(space: RuleSpace, sigma: int, eta: float, max_len: int = 3, minimal_only: bool = True, order: str = "level", cap: int | None = None) -> list[Found]:
    """All valid rules; minimal ones only, or with all their valid supersets. Orders: by level, one job a level; depth first, one job for the children of a node; hybrid, the first two levels at once and depth first below them."""
    out, closed = [], {}
    queue = [[((), h) for h in space.heads]]
    while queue:
        if order == "level" or (order == "hybrid" and all(len(n[0]) < 2 for g in queue for n in g)):
            group, queue = [n for g in queue for n in g], []
        else:
            group = queue.pop()
        group = [n for n in group if not any(c < frozenset(n[0]) for c in closed.get(n[1], ()))]
        counts = space.evaluate([n for n in group if n[0]])
        for node in group:
            expand = True
            if node[0]:
                f = Found.of(space, node, counts[node])
                if f.supp < sigma:
                    closed.setdefault(node[1], []).append(frozenset(node[0]))
                    continue
                if f.conf is not None and f.conf >= eta - EPS:
                    out.append(f)
                    if minimal_only:
                        closed.setdefault(node[1], []).append(frozenset(node[0]))
                        expand = False
            if expand and len(node[0]) < max_len:
                queue.append([(b, node[1]) for b in space.children(*node)])
        if cap is not None and len(out) >= cap:
            break
    if minimal_only:
        out = [f for f in out if not any(g.head == f.head and set(g.body) < set(f.body) for g in out)]
    return sorted(out, key=lambda f: f.key)[:cap]


def mine_training_rules(space: RuleSpace, cap: int, sigma: int, eta: float, max_len: int = 2, mode: str = "level", seed: int = 0) -> list[Found]:
    """At most `cap` rules to train a relevance model on, supersets of valid ones too: level by level, or random combinations of choices, of which all that are valid stay."""
    if mode == "level":
        return mine_all_rules(space, sigma, eta, max_len, minimal_only=False, cap=cap)
    draw, nodes = random.Random(seed), set()
    for _ in range(20 * cap):
        head = draw.choice(space.heads)
        free = [c.name for c in space.choices if c.name != head and not space._trivial(c, space.by_name[head])]
        body = draw.sample(free, draw.randint(1, min(max_len, len(free))))
        nodes.add((tuple(sorted(body, key=space.order.__getitem__)), head))
        if len(nodes) >= 4 * cap:
            break
    nodes = sorted(nodes)
    found = [Found.of(space, n, c) for n, c in space.evaluate(nodes).items()]
    valid = sorted((f for f in found if f.supp >= sigma and f.conf is not None and f.conf >= eta - EPS), key=lambda f: f.key)
    return draw.sample(valid, min(cap, len(valid)))


def greedy_select(found: list[Found], k: int, lam: float, relevance, diversity, scaled: bool = True) -> list[Found]:
    """k greedy rounds over rules that are all known: the reference for the miner's pruning."""
    chosen, unit = [], 1.0 / k if scaled else 1.0
    while len(chosen) < k and len(chosen) < len(found):
        rules = [f.rule for f in chosen]
        rest = [f for f in found if f not in chosen]
        scores = [(lam * unit * relevance(f) + (1 - lam) * diversity.gain(f.rule, rules), f) for f in rest]
        top = max(s for s, _ in scores)
        chosen.append(min((f for s, f in scores if s >= top - EPS), key=lambda f: f.key))
    return chosen


def mine_then_greedy(space, k, sigma, eta, lam=1 / 3, relevance=None, diversity=None, max_len=3) -> list[Found]:
    """Without pruning by score: all minimal valid rules first, then k rounds."""
    relevance = relevance or SupportConfidence(space.max_support())
    return greedy_select(mine_all_rules(space, sigma, eta, max_len), k, lam, relevance, diversity or NoDiversity())


def mine_topk_relevance_only(space, k, sigma, eta, relevance=None, max_len=3) -> MiningResult:
    """The k most relevant rules; a heap's worst member bounds the search."""
    relevance = relevance or SupportConfidence(space.max_support())
    heap, closed, examined, ties = [], {}, 0, itertools.count()
    queue = [((), h) for h in space.heads]
    while queue:
        group = [n for n in queue if not any(c < frozenset(n[0]) for c in closed.get(n[1], ()))]
        queue = []
        counts = space.evaluate([n for n in group if n[0]])
        for node in group:
            if node[0]:
                examined += 1
                f = Found.of(space, node, counts[node])
                if f.supp < sigma:
                    closed.setdefault(node[1], []).append(frozenset(node[0]))
                    continue
                if f.conf is not None and f.conf >= eta - EPS:
                    closed.setdefault(node[1], []).append(frozenset(node[0]))
                    heapq.heappush(heap, (round(relevance(f), 12), (-len(f.body), _Reverse(f.rule.rule_id)), next(ties), f))
                    if len(heap) > k:
                        heapq.heappop(heap)
                    continue
                if len(heap) == k and relevance.bound(f) < heap[0][0] - EPS:
                    continue
            if len(node[0]) < max_len:
                queue += [(b, node[1]) for b in space.children(*node)]
    best = [x[-1] for x in sorted(heap, key=lambda x: (-x[0], x[3].key))]
    return MiningResult(best, sum(relevance(f) for f in best), "complete" if len(best) == k else "exhausted", {"evaluated": examined, "jobs": space.jobs})


class _Reverse:
    def __init__(self, text):
        self.text = text

    def __lt__(self, other):
        return self.text > other.text

    def __eq__(self, other):
        return self.text == other.text


def pick_random_rules(found: list[Found], k: int, seed: int = 0) -> list[Found]:
    """k rules drawn uniformly."""
    return random.Random(seed).sample(sorted(found, key=lambda f: f.key), min(k, len(found)))


def rerank_mmr(found: list[Found], k: int, lam: float, relevance, similarity) -> list[Found]:
    """Maximal marginal relevance: relevance less the greatest similarity to what is chosen."""
    chosen = []
    while len(chosen) < min(k, len(found)):
        score = lambda f: lam * relevance(f) - (1 - lam) * max([0.0, *(similarity(f.rule, g.rule) for g in chosen)])  # noqa: E731, B023
        chosen.append(min((f for f in found if f not in chosen), key=lambda f: (-round(score(f), 12), f.key)))
    return chosen


def mine_maxmin_two_runs(space, k, sigma, eta, lam, relevance, diversity, max_len=3) -> MiningResult:
    """For Max-Min diversity: one run on relevance alone and one on diversity alone; the better under the true weight. Never below a quarter of the best."""
    runs = [mine_topk_diverse(space, k, sigma, eta, x, relevance, diversity, max_len) for x in (1.0, 0.0)]
    score = lambda run: _value(run.rules, relevance, diversity, lam, k)
    best = max(runs, key=score)
    best.value = score(best)
    return best


def _value(found, relevance, diversity, lam, k):
    known = {f.rule.rule_id: relevance(f) for f in found}
    return objective([f.rule for f in found], lambda r: known[r.rule_id], diversity, lam, k)


def best_subset(found: list[Found], k: int, lam: float, relevance, diversity) -> tuple[float, list[Found]]:
    """The optimum by trying all subsets; for a dozen rules."""
    return max(((_value(list(s), relevance, diversity, lam, k), list(s)) for s in itertools.combinations(sorted(found, key=lambda f: f.key), min(k, len(found)))), key=lambda x: x[0])


def swap_search(found: list[Found], k: int, lam: float, relevance, diversity, starts: int = 100, seed: int = 0) -> tuple[float, list[Found]]:
    """Best of many random starts, each improved by single swaps until none helps."""
    best = (float("-inf"), [])
    for start in range(starts):
        now = pick_random_rules(found, k, seed + start)
        value = _value(now, relevance, diversity, lam, k)
        improved = True
        while improved:
            improved = False
            for i, f in itertools.product(range(len(now)), found):
                if f not in now:
                    other = [*now[:i], f, *now[i + 1 :]]
                    v = _value(other, relevance, diversity, lam, k)
                    if v > value + EPS:
                        now, value, improved = other, v, True
        if value > best[0] + EPS:
            best = (value, now)
    return best
