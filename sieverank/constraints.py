"""Aggregation constraints: their terms, their properties and their evaluation.

A constraint is a conjunction of terms ``AGG(attribute WHERE predicate) cmp
bound``; the aggregate runs over the tuples inside one joined row.  A tuple's
contribution to a term is its attribute where it has one and meets the
predicate; otherwise nothing (MIN, MAX) or zero (SUM).  Over nothing at all,
SUM and COUNT are 0, MIN is +infinity, MAX is -infinity and AVG fails.

COUNT is read as SUM of ones and AVG as SUM: against ``m * bound`` when it has
no predicate and m relations carry the attribute, never null; else of
``attribute - bound`` against 0 with signs kept, beside a COUNT of at least one.
"""

from __future__ import annotations

import operator
from dataclasses import dataclass, replace
from enum import Enum
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

COMPARE = {"<=": operator.le, ">=": operator.ge, "=": operator.eq, "<": operator.lt, ">": operator.gt}


class Property(Enum):
    DIRECT = "direct"
    MONOTONE = "monotone"
    ANTI_MONOTONE = "anti-monotone"
    DIRECT_THEN_MONOTONE = "direct, then monotone"
    CONDITIONAL = "anti-monotone once above the bound"
    NONE = "none"


@dataclass(frozen=True)
class Test:
    """attribute cmp constant, inside a predicate."""

    attribute: str
    compare: str
    constant: object

    def column(self) -> Column:
        return COMPARE[self.compare](F.col(self.attribute), F.lit(self.constant))

    def holds(self, row: dict) -> bool:
        return row.get(self.attribute) is not None and COMPARE[self.compare](row[self.attribute], self.constant)

    def __str__(self) -> str:
        constant = "'" + self.constant.replace("'", "''") + "'" if isinstance(self.constant, str) else self.constant
        return f"{self.attribute} {self.compare} {constant}"


@dataclass(frozen=True)
class Term:
    aggregate: str
    attribute: str | None
    compare: str
    bound: float
    where: tuple[Test, ...] = ()
    #: Subtracted from the attribute; set when AVG is read as SUM.
    shift: float = 0
    #: Whether contributions may be negative.
    signed: bool = False

    def __post_init__(self):
        if self.aggregate not in ("MIN", "MAX", "SUM", "COUNT", "AVG"):
            raise ValueError(f"no such aggregate: {self.aggregate}")
        if self.compare not in COMPARE:
            raise ValueError(f"no such comparison: {self.compare}")
        if self.attribute is None and self.aggregate not in ("COUNT", "SUM"):
            raise ValueError(f"{self.aggregate} needs an attribute")

    def __str__(self) -> str:
        inside = self.attribute or "*"
        if self.where:
            inside += " WHERE " + " AND ".join(map(str, self.where))
        return f"{self.aggregate}({inside}) {self.compare} {self.bound:.15g}"

    @property
    def attributes(self) -> set[str]:
        return {t.attribute for t in self.where} | ({self.attribute} if self.attribute else set())

    def rewritten(self, carriers: int, nullable: bool = False) -> tuple[Term, ...]:
        """In terms of MIN, MAX and SUM; ``carriers`` relations have the attribute, null in some tuples if ``nullable``."""
        if self.aggregate == "COUNT":
            return (replace(self, aggregate="SUM"),) if self.attribute is None else (replace(self, aggregate="SUM", attribute=None, where=self.where + (Test(self.attribute, "", None),)),)
        if self.aggregate != "AVG":
            return (self,)
        if not self.where and carriers and not nullable:
            return (replace(self, aggregate="SUM", bound=self.bound * carriers),)
        some = Term("SUM", None, ">=", 1, self.where + (Test(self.attribute, "", None),))
        return (replace(self, aggregate="SUM", bound=0, shift=self.bound, signed=True), some)

    def contribution(self, columns: set[str]) -> Column:
        """What a tuple with ``columns`` adds; null is nothing."""
        needed = self.attributes
        nothing = F.lit(0) if self.aggregate == "SUM" else F.lit(None).cast("double")
        if not needed <= columns:
            return nothing
        own = F.lit(1) if self.attribute is None else F.col(self.attribute)
        if not self.where and not self.shift and self.attribute:
            return F.coalesce(own, F.lit(0)) if self.aggregate == "SUM" else own
        if self.shift:
            own = own - F.lit(self.shift)
        met = own.isNotNull()
        for t in self.where:
            met = met & (F.col(t.attribute).isNotNull() if not t.compare else F.coalesce(t.column(), F.lit(False)))
        return F.when(met, own).otherwise(nothing)

    def contribution_of(self, row: dict):
        """The same for a plain dict of a tuple."""
        met = all(row.get(t.attribute) is not None if not t.compare else t.holds(row) for t in self.where)
        own = 1 if self.attribute is None else row.get(self.attribute)
        if not met or own is None:
            return 0 if self.aggregate == "SUM" else None
        return own - self.shift if self.shift else own

    def property(self) -> Property:
        if self.aggregate == "SUM":
            if self.signed:
                return Property.NONE
            return {"<": Property.ANTI_MONOTONE, "<=": Property.ANTI_MONOTONE, "=": Property.CONDITIONAL}.get(self.compare, Property.MONOTONE)
        if self.compare == "=":
            return Property.DIRECT_THEN_MONOTONE
        lower = self.compare in (">", ">=")
        return Property.DIRECT if lower == (self.aggregate == "MIN") else Property.MONOTONE

    def satisfied(self, parts: list[Column]) -> Column:
        """Whether the contributions of all participants meet the term."""
        if self.aggregate == "SUM":
            return COMPARE[self.compare](reduce(operator.add, parts), F.lit(self.bound))
        best = parts[0] if len(parts) == 1 else (F.least if self.aggregate == "MIN" else F.greatest)(*parts)
        empty = self.compare in ((">", ">=") if self.aggregate == "MIN" else ("<", "<="))
        return F.coalesce(COMPARE[self.compare](best, F.lit(self.bound)), F.lit(empty))

    def satisfied_by(self, parts: list) -> bool:
        if self.aggregate == "SUM":
            return COMPARE[self.compare](sum(parts), self.bound)
        parts = [p for p in parts if p is not None]
        if not parts:
            return self.compare in ((">", ">=") if self.aggregate == "MIN" else ("<", "<="))
        return COMPARE[self.compare](min(parts) if self.aggregate == "MIN" else max(parts), self.bound)

    def necessary(self) -> str | None:
        """The comparison that each single contribution must meet, if any."""
        kind = self.property()
        if kind in (Property.DIRECT, Property.ANTI_MONOTONE):
            return self.compare
        if kind is Property.CONDITIONAL:
            return "<="
        if kind is Property.DIRECT_THEN_MONOTONE:
            return ">=" if self.aggregate == "MIN" else "<="
        return None

    def promising(self, part: Column) -> Column | None:
        """Whether one tuple may take part in a satisfying row; None: any may."""
        need = self.necessary()
        if need is None:
            return None
        met = COMPARE[need](part, F.lit(self.bound))
        return met if self.aggregate == "SUM" else part.isNull() | met

    def scan_filter(self, columns: set[str]) -> Column | None:
        """What ``promising`` says, on the bare attribute, in a form that scans take."""
        need = self.necessary()
        if need is None or self.where or self.shift or self.attribute not in columns:
            return None
        met = COMPARE[need](F.col(self.attribute), F.lit(self.bound))
        return met | F.col(self.attribute).isNull() if self.aggregate != "SUM" or COMPARE[need](0, self.bound) else met

    def promising_value(self, part) -> bool:
        need = self.necessary()
        return need is None or part is None or COMPARE[need](part, self.bound)

    def partial_ok(self, parts: list) -> bool:
        """Whether a partial row can still be completed, as far as the kind tells."""
        need = self.necessary()
        if need is None:
            return True
        if self.aggregate == "SUM":
            return COMPARE[need](sum(parts), self.bound)
        return all(self.promising_value(p) for p in parts)

    def partial(self, parts: list[Column]) -> Column | None:
        """``partial_ok`` for sums, on columns; None where single tuples say it all."""
        need = self.necessary()
        return COMPARE[need](reduce(operator.add, parts), F.lit(self.bound)) if need and self.aggregate == "SUM" else None

    def merged(self, parts: list[Column]) -> Column:
        """The contribution of several participants taken as one."""
        if self.aggregate == "SUM":
            return reduce(operator.add, parts)
        return parts[0] if len(parts) == 1 else (F.least if self.aggregate == "MIN" else F.greatest)(*parts)

    def coordinate(self, part: Column) -> tuple[str, Column] | None:
        """("max", c): more is better; ("same", c): equal only; None: no say."""
        if self.aggregate == "SUM":
            if self.compare in (">=", ">"):
                if self.signed:
                    return "max", part
                enough = COMPARE[self.compare](part, F.lit(self.bound))
                return "max", F.when(enough, F.lit(float("inf"))).otherwise(part.cast("double"))
            return ("max", -part) if self.compare != "=" else ("same", part)
        if self.property() is Property.DIRECT:
            return None
        return "max", F.coalesce(COMPARE[self.compare](part, F.lit(self.bound)), F.lit(False)).cast("int")

    def coordinate_of(self, part):
        if self.aggregate == "SUM":
            if self.compare in (">=", ">"):
                return "max", float("inf") if not self.signed and COMPARE[self.compare](part, self.bound) else part
            return ("max", -part) if self.compare != "=" else ("same", part)
        if self.property() is Property.DIRECT:
            return None
        return "max", int(part is not None and COMPARE[self.compare](part, self.bound))


@dataclass(frozen=True)
class Constraint:
    """A conjunction of terms; the empty one holds always."""

    terms: tuple[Term, ...] = ()

    def __str__(self) -> str:
        return " AND ".join(map(str, self.terms))

    def rewritten(self, columns: list[set[str]], signed: set[str] = frozenset(), nullable: set[str] = frozenset()) -> tuple[Term, ...]:
        """Terms in MIN, MAX and SUM for relations with these columns."""
        out = []
        for t in self.terms:
            for r in t.rewritten(sum(t.attributes <= c for c in columns), t.attribute in nullable):
                out.append(replace(r, signed=True) if r.attribute in signed and r.aggregate == "SUM" else r)
        return tuple(out)
