"""Rules: conjunctions of predicates over tuple variables that imply one predicate. A rule is a driver-side value; it never holds data."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import cached_property

NEGATION = {"=": "<>", "<>": "=", "<": ">=", ">=": "<", ">": "<=", "<=": ">"}


@dataclass(frozen=True, order=True)
class Term:
    """An attribute of a tuple variable."""

    var: str
    attr: str

    def __str__(self):
        return f"{self.var}.{self.attr}"


@dataclass(frozen=True)
class Predicate:
    """left op right: right is a term, a constant, or for op 'model:<name>' the second variable's term. Any comparison with a null does not hold."""

    left: Term
    op: str
    right: Term | str | int | float

    @property
    def is_model(self) -> bool:
        return self.op.startswith("model:")

    @property
    def model(self) -> str:
        return self.op.partition(":")[2]

    @cached_property
    def vars(self) -> frozenset[str]:
        return frozenset({self.left.var} | ({self.right.var} if isinstance(self.right, Term) else set()))

    @property
    def unary(self) -> bool:
        return len(self.vars) == 1

    def rename(self, names: dict[str, str]) -> "Predicate":
        move = lambda t: Term(names.get(t.var, t.var), t.attr) if isinstance(t, Term) else t
        return Predicate(move(self.left), self.op, move(self.right))

    def __str__(self):
        if self.is_model:
            return f"{self.model}({self.left}, {self.right})"
        right = f"'{self.right}'" if isinstance(self.right, str) else str(self.right)
        return f"{self.left} {self.op} {right}"


def const(var: str, attr: str, op: str, value) -> Predicate:
    return Predicate(Term(var, attr), op, value)


def cmp(v1: str, a1: str, op: str, v2: str, a2: str) -> Predicate:
    return Predicate(Term(v1, a1), op, Term(v2, a2))


def model(name: str, v1: str, a1: str, v2: str, a2: str) -> Predicate:
    """A model predicate: it holds for the pairs of ids in the relation `name` (tid_t, tid_s)."""
    return Predicate(Term(v1, a1), f"model:{name}", Term(v2, a2))


def eq(attr: str, other: str | None = None) -> Predicate:
    return cmp("t", attr, "=", "s", other or attr)


@dataclass(frozen=True)
class Rule:
    """atoms (variable, relation), body and head. The head's variables are the rule's pivots; other variables are existential."""

    atoms: tuple[tuple[str, str], ...]
    body: tuple[Predicate, ...]
    head: Predicate
    name: str = field(default="", compare=False)
    parts: tuple[str, ...] = field(default=(), compare=False)  # names of a space's choices, the head's last

    def __post_init__(self):
        known = {v for v, _ in self.atoms}
        for p in (*self.body, self.head):
            if not p.vars <= known:
                raise ValueError(f"{p} uses a variable without a relation")

    @cached_property
    def pivots(self) -> tuple[str, ...]:
        return tuple(v for v, _ in self.atoms if v in self.head.vars)

    @cached_property
    def relations(self) -> dict[str, str]:
        return dict(self.atoms)

    @cached_property
    def rule_id(self) -> str:
        return self.name or self.to_text()

    def to_text(self) -> str:
        return ", ".join(f"{r}({v})" for v, r in self.atoms) + ": " + (" & ".join(map(str, self.body)) or "true") + f" -> {self.head}"

    @cached_property
    def predicate_cover(self) -> frozenset[str]:
        return frozenset(self._plain(p) for p in (*self.body, self.head))

    @cached_property
    def attribute_cover(self) -> frozenset[str]:
        """Attributes, with their relations, that the rule's predicates use; variables don't count."""
        terms = [t for p in (*self.body, self.head) for t in (p.left, p.right) if isinstance(t, Term)]
        return frozenset(f"{self.relations[t.var]}.{t.attr}" for t in terms)

    def _plain(self, p: Predicate) -> str:
        """A predicate by relation instead of variable, so that rules can be compared."""
        side = lambda t: f"{self.relations[t.var]}.{t.attr}" if isinstance(t, Term) else repr(t)
        return f"{side(p.left)} {p.op} {side(p.right)}"

    def less_restrictive(self, other: "Rule", strict: bool = False) -> bool:
        """Whether this rule has the same head and no predicate that the other lacks."""
        mine, theirs = set(map(str, self.body)), set(map(str, other.body))
        return str(self.head) == str(other.head) and (mine < theirs if strict else mine <= theirs)


def rule(relations: str | dict[str, str], body, head, name: str = "") -> Rule:
    """A rule over one relation (variables t and s) or over a mapping of variables to relations."""
    atoms = tuple(relations.items()) if isinstance(relations, dict) else tuple((v, relations) for v in sorted(set().union(*(p.vars for p in (*body, head))), reverse=True))
    return Rule(atoms, tuple(body), head, name)


def fd(relation: str, lhs: list[str], rhs: str) -> Rule:
    return rule({"t": relation, "s": relation}, [eq(a) for a in lhs], eq(rhs))


def cfd(relation: str, lhs: list[str], rhs: str, pattern: dict) -> Rule:
    """A functional dependency within the tuples that carry the pattern's constants."""
    fixed = [const(v, a, "=", c) for a, c in pattern.items() for v in ("t", "s")]
    return rule({"t": relation, "s": relation}, [eq(a) for a in lhs] + fixed, eq(rhs))


def denial(relations: dict[str, str], predicates: list[Predicate]) -> list[Rule]:
    """The rules of a denial constraint: each comparison in turn is negated and becomes the head."""
    out = []
    for i, p in enumerate(predicates):
        if not p.is_model:
            out.append(Rule(tuple(relations.items()), tuple(q for j, q in enumerate(predicates) if j != i), Predicate(p.left, NEGATION[p.op], p.right)))
    return out


def matching(left: str, right: str, equal: list[tuple[str, str]], similar: list[tuple[str, str, str]], ids: tuple[str, str]) -> Rule:
    """A matching dependency: equalities and model predicates (name, attribute, attribute) that identify two relations' ids."""
    body = [cmp("t", a, "=", "s", b) for a, b in equal] + [model(n, "t", a, "s", b) for n, a, b in similar]
    return Rule((("t", left), ("s", right)), tuple(body), cmp("t", ids[0], "=", "s", ids[1]))


_COMPARISON = re.compile(r"(\w+)\.(\w+)\s*(<>|<=|>=|=|<|>)\s*(?:(\w+)\.(\w+)|'([^']*)'|(-?\d+(?:\.\d+)?))$")
_MODEL = re.compile(r"(\w+)\((\w+)\.(\w+),\s*(\w+)\.(\w+)\)$")


def parse_predicate(text: str) -> Predicate:
    text = text.strip()
    if m := _MODEL.match(text):
        return model(*m.groups())
    if not (m := _COMPARISON.match(text)):
        raise ValueError(f"not a predicate: {text}")
    v1, a1, op, v2, a2, word, number = m.groups()
    if v2:
        return cmp(v1, a1, op, v2, a2)
    return const(v1, a1, op, word if word is not None else float(number) if "." in number else int(number))


def parse(text: str, name: str = "") -> Rule:
    """The rule of a text as `to_text` writes it: relation(variable), ...: predicate & predicate -> predicate."""
    atoms, _, rest = text.partition(":")
    body, _, head = rest.rpartition("->")
    pairs = tuple((v, r) for r, v in re.findall(r"(\w+)\((\w+)\)", atoms))
    return Rule(pairs, tuple(parse_predicate(p) for p in body.split("&") if p.strip() not in ("", "true")), parse_predicate(head), name)
