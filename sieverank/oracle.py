"""DuckDB SQL of the same questions: full join, filter, sort, limit."""

from __future__ import annotations

from .constraints import Constraint, Term
from .parser import parse


def _literal(x) -> str:
    return "'" + x.replace("'", "''") + "'" if isinstance(x, str) else repr(x)


def _part(t: Term, side: str, columns: set[str]) -> str | None:
    """A tuple's attribute where it counts, else null; None: the relation lacks it."""
    if not t.attributes <= columns:
        return None
    own = "1" if t.attribute is None else f"{side}.{t.attribute}"
    tests = [f"{side}.{x.attribute} {x.compare} {_literal(x.constant)}" for x in t.where]
    return f"case when {' and '.join(tests)} then {own} end" if tests else own


def term_sql(t: Term, sides: list[tuple[str, set[str]]]) -> str:
    parts = [p for p in (_part(t, s, c) for s, c in sides) if p is not None]
    if t.aggregate in ("SUM", "COUNT"):
        one = (lambda p: f"case when ({p}) is not null then 1 else 0 end") if t.aggregate == "COUNT" else (lambda p: f"coalesce({p}, 0)")
        return f"{' + '.join(map(one, parts)) or '0'} {t.compare} {t.bound}"
    if t.aggregate == "AVG":
        total = " + ".join(f"coalesce({p}, 0)" for p in parts)
        count = " + ".join(f"case when ({p}) is not null then 1 else 0 end" for p in parts)
        return f"(({count}) > 0 and {total} {t.compare} {t.bound} * ({count}))"
    empty = t.compare in ((">", ">=") if t.aggregate == "MIN" else ("<", "<="))
    return f"coalesce({'least' if t.aggregate == 'MIN' else 'greatest'}({', '.join(parts)}) {t.compare} {t.bound}, {str(empty).lower()})"


def constraint_sql(constraint: Constraint | str, sides: list[tuple[str, set[str]]]) -> str:
    constraint = parse(constraint) if isinstance(constraint, str) else constraint
    return " and ".join(f"({term_sql(t, sides)})" for t in constraint.terms) or "true"


def top_k_sql(relations: list[str], columns: list[set[str]], constraint: Constraint | str, k: int, on: str = "key", score: str | None = None, extra: str = "true", ties: bool = False, links: list[tuple[str, str]] | None = None) -> str:
    """``relations``: subqueries of shape (tid, j, v, ...)."""
    n = len(relations)
    names = [f"r{i}" for i in range(1, n + 1)]
    joins = names[0]
    for i in range(1, n):
        if links:
            joins += f" join {names[i]} on {names[i - 1]}.{links[i - 1][0]} = {names[i]}.{links[i - 1][1]}"
        elif on == "key":
            joins += f" join {names[i]} on {names[i]}.j = r1.j"
        else:
            joins += f" cross join {names[i]}"
    ids = ", ".join(f"tid_{i}" for i in range(1, n + 1))
    score = score or " + ".join(f"{x}.v" for x in names)
    rows = f"select {score} as score, {', '.join(f'{x}.tid as tid_{i}' for i, x in enumerate(names, 1))} from {joins} where {constraint_sql(constraint, list(zip(names, columns)))} and {extra}"
    place = "rank() over (order by score desc)" if ties else f"row_number() over (order by score desc, {ids})"
    with_ = "with " + ", ".join(f"{x} as {r}" for x, r in zip(names, relations))
    return f"{with_} select * from (select {place} as rank, score, {ids} from ({rows})) where rank <= {k}"
