"""The definition of rules, printed as DuckDB SQL over explicit joins. It shares no code with the engine's strategies and serves as their oracle."""

from __future__ import annotations

from rulediv.plans.rules import Predicate, Rule, Term
from rulediv.sources.planted import RELATIONS, relation_sql


def term(x) -> str:
    if isinstance(x, Term):
        return f"{x.var}.{x.attr}"
    return "'" + x.replace("'", "''") + "'" if isinstance(x, str) else str(x)


def condition(p: Predicate, models: dict[str, str]) -> str:
    if p.is_model:
        return f"EXISTS (SELECT 1 FROM ({models[p.model]}) m WHERE m.tid_t = {p.left.var}.tid AND m.tid_s = {p.right.var}.tid)"
    return f"{term(p.left)} {p.op} {term(p.right)}"


def source(name: str, tids: dict[str, str]) -> str:
    if name in RELATIONS:
        return f"({relation_sql(name)})"
    return f"(SELECT {tids[name]} AS tid, * FROM {name})"


def satisfying(r: Rule, part: str = "body", distinct_pairs: bool = False, tids: dict[str, str] | None = None, models: dict[str, str] | None = None) -> str:
    """Distinct pivots (tid_t, tid_s or tid_t) that satisfy the body, the whole rule, or violate the head."""
    tids, models = tids or {}, models or {}
    relations = ", ".join(f"{source(rel, tids)} AS {v}" for v, rel in r.atoms)
    parts = [condition(p, models) for p in r.body]
    head = condition(r.head, models)
    if part == "rule":
        parts.append(head)
    if distinct_pairs and len(r.pivots) == 2:
        parts.append(f"{r.pivots[0]}.tid <> {r.pivots[1]}.tid")
    columns = ", ".join(f"{v}.tid AS {c}" for v, c in zip(r.pivots, ("tid_t", "tid_s")))
    where = " AND ".join(parts) or "true"
    if part == "violations":
        # Existential variables: a pair violates only if no valuation of it satisfies the head's predicate.
        return f"SELECT DISTINCT {columns} FROM {relations} WHERE {where} AND NOT coalesce({head}, false)"
    return f"SELECT DISTINCT {columns} FROM {relations} WHERE {where}"


def stats(r: Rule, distinct_pairs: bool = False, tids=None, models=None, name: str | None = None) -> str:
    """One row: rule_id, spset_x, spset_rule, supp, conf."""
    x, both = satisfying(r, "body", distinct_pairs, tids, models), satisfying(r, "rule", distinct_pairs, tids, models)
    supp = "n_rule * n_rule" if len(r.pivots) == 1 else "n_rule"
    rule_id = (name or r.rule_id).replace("'", "''")
    return f"SELECT '{rule_id}' AS rule_id, n_x AS spset_x, n_rule AS spset_rule, {supp} AS supp, round(n_rule / nullif(n_x, 0)::DOUBLE, 6) AS conf FROM (SELECT count(*) AS n_x FROM ({x})), (SELECT count(*) AS n_rule FROM ({both}))"
