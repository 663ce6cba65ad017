"""Joined rows formed in blocks, best scores first, of which each block keeps its k best.

A key's rows are dealt to parts of at most about ``BLOCK`` rows a relation, and
every combination of parts meets in one task, so a hot key is never met whole.
Inside a block each relation stands in access order (value descending, then
id).  A partial row meets the next relation from its start, and goes on only as
far as scores still reach the block's k-th best so far: what is left out could
not be among the k best rows, whatever the constraint says of it.

With ``skip`` the terms say more: along the access order, the extremes of the
contributions so far tell the first place where a partial row can be completed,
and partial rows that nothing completes go at once.  Without it (the yardstick)
terms are looked at on complete rows only.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..cluster import ship
from ..constraints import COMPARE
from ..model import RankJoinQuery, feasible, join_all

#: Rows of a relation in one block, and joined rows formed at once.
BLOCK, AT_ONCE = 1 << 17, 1 << 20


def fits(q: RankJoinQuery, sides: list[DataFrame]) -> bool:
    """Whether blocks can say this query: one key or none, whole numbers as values, no ties to report, scores of arrays."""
    numbers = all(isinstance(s.schema["v"].dataType, T.IntegralType) for s in sides)
    contributions = all(isinstance(f.dataType, (T.IntegralType, T.DoubleType)) for s in sides for f in s.schema if f.name[0] == "c")
    return not isinstance(q.on, list) and q.ties != "include" and q.n > 1 and q.score.kind != "user" and numbers and contributions


def best_of_blocks(q: RankJoinQuery, sides: list[DataFrame], skip: bool, block: int | None = None, held: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """(score, tid_1, ...): the k best rows of every block, so the k best of all are among them.

    The relations' rows are read twice, to count keys and to join; ``held`` may store them between.
    """
    ship(sides[0].sparkSession)
    block, n = block or BLOCK, q.n
    kind = feasible(q, join_all(q, sides)).schema
    if q.k == 0:
        return feasible(q, join_all(q, [s.where("false") for s in sides]))
    # columns of one type in all relations are one column, and parts are told only where keys are split
    named = {c: "{}" if len({_wide(s.schema[c].dataType).simpleString() for s in sides}) == 1 else "{}_of_{}" for c in sides[0].columns if c != "k"}
    own = [s.select("k", *(F.col(c).cast(_wide(s.schema[c].dataType)).alias(name.format(c, i)) for c, name in named.items()), F.lit(i).cast("byte").alias("side")) for i, s in enumerate(sides)]
    wide = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), own)
    wide = held(wide) if held else wide
    # keys with more rows than a block are few: no more than rows / block of them, and most often none
    large = wide.groupBy("k", "side").count().where(F.col("count") > block)
    split = not large.isEmpty()
    for j in range(n if split else 0):
        hot = large.where(F.col("side") == j).select(F.col("k").alias("hot"), F.ceil(F.col("count") / block).cast("int").alias(f"p{j}"))
        wide = wide.join(F.broadcast(hot), F.col("k") == F.col("hot"), "left").drop("hot").withColumn(f"p{j}", F.coalesce(f"p{j}", F.lit(1)))
        part = F.pmod(F.xxhash64(F.lit(7), named["t"].format("t", j)), F.col(f"p{j}")).cast("int")
        wide = wide.withColumn(f"p{j}", F.explode(F.when(F.col("side") == j, F.array(part)).otherwise(F.sequence(F.lit(0), F.col(f"p{j}") - 1))))
    terms, score, limit, strict, ordered = q.terms, q.score, q.k, q.score.strict, q.combination
    target = pa.schema([(f.name, _arrow(f.dataType)) for f in kind])

    best = np.empty(0, dtype=np.int64)  # scores of the k best rows that the task at hand has formed so far, in any block

    def run(table: pa.Table) -> pa.Table:
        nonlocal best
        parts = table.column("side").to_numpy()
        own = [table.filter(pa.array(parts == i)).select([name.format(c, i) for c, name in named.items()]).rename_columns(list(named)) for i in range(n)]
        if any(not x.num_rows for x in own):
            return target.empty_table()
        own = [x.sort_by([("v", "descending"), ("t", "ascending")]) for x in own]
        floor = best[-1] if len(best) == limit else None
        found = Block([_Side(x, terms) for x in own], terms, score, limit, strict, skip, ordered, floor).run()
        best = -np.sort(-np.concatenate([best, found.scores]))[:limit]
        ids = [x.column("t").take(pa.array(found.rows[i])).cast(target.field(i + 1).type) for i, x in enumerate(own)]
        return pa.Table.from_arrays([pa.array(found.scores).cast(target.field(0).type), *ids], schema=target)

    return wide.groupBy("k", *(f"p{i}" for i in range(n if split else 0))).applyInArrow(run, kind)


def _wide(kind: T.DataType) -> T.DataType:
    return T.LongType() if isinstance(kind, T.IntegralType) else kind


def _arrow(kind: T.DataType) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)


class _Side:
    """One relation's rows of a block in access order: values, place of each id, contributions by term."""

    def __init__(self, table: pa.Table, terms: tuple):
        self.v = table.column("v").to_numpy().astype(np.int64)
        ids = table.column("t")
        order = np.asarray(pa.compute.sort_indices(ids))
        self.place = np.empty(len(order), dtype=np.int64)
        self.place[order] = np.arange(len(order))
        self.ids = ids
        self.sums: list[tuple[str, float, np.ndarray]] = []
        self.all = np.ones(len(order), dtype=bool)
        self.some: list[np.ndarray] = []
        for p, t in enumerate(terms):
            part = table.column(f"c{p}")
            nothing = np.asarray(part.is_null())
            c = part.fill_null(0).to_numpy()
            if c.dtype.kind == "f":
                c = np.where(np.isnan(c), np.inf, c)  # Spark holds it for larger than all numbers
            if t.aggregate == "SUM":
                self.sums.append((t.compare, t.bound, c))
                continue
            need, met = t.necessary(), COMPARE[t.compare](c, t.bound) & ~nothing
            if need:
                self.all &= nothing | COMPARE[need](c, t.bound)
            if need != t.compare:
                self.some.append(met)


class _Found:
    """The k best rows so far: score, then the places of their ids."""

    def __init__(self, n: int, limit: int):
        self.limit, self.scores = limit, np.empty(0, dtype=np.int64)
        self.rows, self.places = [np.empty(0, dtype=np.int64)] * n, [np.empty(0, dtype=np.int64)] * n

    @property
    def full(self) -> bool:
        return len(self.scores) >= self.limit

    def add(self, scores: np.ndarray, rows: list[np.ndarray], places: list[np.ndarray]) -> None:
        if self.full:
            can = scores >= self.scores[-1]
            scores, rows, places = scores[can], [r[can] for r in rows], [p[can] for p in places]
        if not len(scores):
            return
        scores = np.concatenate([self.scores, scores])
        rows, places = ([np.concatenate(x) for x in zip(a, b)] for a, b in ((self.rows, rows), (self.places, places)))
        top = np.lexsort((*reversed(places), -scores))[: self.limit]
        self.scores, self.rows, self.places = scores[top], [r[top] for r in rows], [p[top] for p in places]


def _first(n: int, holds, size: int) -> np.ndarray:
    """For each of ``n`` rows the first place in 0 ... size where ``holds(rows, places)``, which once true stays so."""
    low, high = np.zeros(n, dtype=np.int64), np.full(n, size, dtype=np.int64)
    open_ = np.arange(n)
    while len(open_):
        open_ = open_[low[open_] < high[open_]]
        mid = (low[open_] + high[open_]) >> 1
        yes = holds(open_, mid)
        high[open_[yes]] = mid[yes]
        low[open_[~yes]] = mid[~yes] + 1
    return low


class Block:
    """``floor``: a score that k rows of other blocks reach; rows below it are not looked for."""

    def __init__(self, sides: list[_Side], terms: tuple, score, limit: int, strict: bool, skip: bool, ordered: bool = False, floor: float | None = None):
        self.floor = floor
        self.sides, self.terms, self.score, self.strict, self.skip, self.ordered = sides, terms, score, strict, skip, ordered
        self.n, self.found, self.limit = len(sides), _Found(len(sides), limit), limit
        self.compares = [(c, b) for c, b, _ in sides[0].sums]
        # of the relations after each one: least and largest contribution to each sum, and whether any meets each extreme
        self.low = [[sum(s.sums[p][2].min() for s in sides[i + 1 :]) for p in range(len(self.compares))] for i in range(self.n)]
        self.high = [[sum(s.sums[p][2].max() for s in sides[i + 1 :]) for p in range(len(self.compares))] for i in range(self.n)]
        self.later = [[any(s.some[e].any() for s in sides[i + 1 :]) for e in range(len(sides[0].some))] for i in range(self.n)]
        if skip:
            self.ahead = [[(np.minimum.accumulate(c), np.maximum.accumulate(c)) for _, _, c in s.sums] for s in sides]
        self.next_met = [[np.logical_or.accumulate(x) for x in s.some] for s in sides]

    def run(self) -> _Found:
        first, at, size = self.sides[0], 0, 64
        while at < len(first.v):
            rows = np.arange(at, min(at + size, len(first.v)))
            least = self._least()
            if least is not None and self._reach([first.v[rows[:1]]], 0)[0] < least:
                break
            at, size = at + size, min(size * 2, 1 << 14)
            self._grow([rows])
        return self.found

    def _least(self):
        """The score that a row must reach to be of use, none so far if any may."""
        known = [x for x in (self.floor, self.found.scores[-1] if self.found.full else None) if x is not None]
        return max(known, default=None)

    def _reach(self, values: list[np.ndarray], i: int) -> np.ndarray:
        """The best score of partial rows of relations 0 ... i."""
        return self.score.array([*values, *(np.full(len(values[0]), s.v[0]) for s in self.sides[i + 1 :])])

    def _possible(self, rows: list[np.ndarray], i: int) -> np.ndarray:
        """Whether some rows of the relations after i might complete these, as far as the terms tell."""
        ok = reduce(np.logical_and, (s.all[r] for s, r in zip(self.sides, rows)))
        for p, (compare, bound) in enumerate(self.compares):
            c = sum(s.sums[p][2][r] for s, r in zip(self.sides, rows))
            if compare != ">" and compare != ">=":
                ok &= COMPARE["<=" if compare == "=" else compare](c + self.low[i][p], bound)
            if compare != "<" and compare != "<=":
                ok &= COMPARE[">=" if compare == "=" else compare](c + self.high[i][p], bound)
        for e in range(len(self.later[i])):
            if not self.later[i][e]:
                ok &= reduce(np.logical_or, (s.some[e][r] for s, r in zip(self.sides, rows)))
        return ok

    def _wanted(self, scores: np.ndarray, rows: list[np.ndarray]) -> np.ndarray:
        """Scores that may still be among the k best; at the k-th score the first id decides."""
        least = self._least()
        if least is None:
            return np.ones(len(scores), dtype=bool)
        kth = self.found.scores[-1] if self.found.full else None
        if kth is None or least > kth:
            return scores >= least
        return (scores > kth) | (scores == kth) & (self.sides[0].place[rows[0]] <= self.found.places[0][-1])

    def _ends(self, rows: list[np.ndarray], i: int) -> np.ndarray:
        """How many of relation i, in access order, each partial row may meet."""
        side, least = self.sides[i], self._least()
        if least is None:
            return np.full(len(rows[0]), len(side.v), dtype=np.int64)
        values = [s.v[r] for s, r in zip(self.sides, rows)]
        if self.score.kind == "sum" and not self.score.weights:
            # the least value that reaches the k-th score, or one more where an equal score would lose by its first id
            need = least - sum(values) - sum(int(s.v[0]) for s in self.sides[i + 1 :])
            if self.found.full and least == self.found.scores[-1]:
                need = need + (self.sides[0].place[rows[0]] > self.found.places[0][-1])
            return np.searchsorted(-side.v, -need, side="right")
        out = lambda at, j: ~self._wanted(self._reach([*(v[at] for v in values), side.v[j]], i), [rows[0][at]])
        return _first(len(rows[0]), out, len(side.v))

    def _starts(self, rows: list[np.ndarray], i: int) -> np.ndarray:
        """The first of relation i, in access order, that may complete each partial row."""
        size = len(self.sides[i].v)
        start = np.zeros(len(rows[0]), dtype=np.int64)
        for p, (compare, bound) in enumerate(self.compares):
            c = sum(s.sums[p][2][r] for s, r in zip(self.sides, rows))
            least, most = self.ahead[i][p]
            if compare != ">" and compare != ">=":
                start = np.maximum(start, _first(len(c), lambda at, j: COMPARE["<=" if compare == "=" else compare](c[at] + least[j] + self.low[i][p], bound), size))
            if compare != "<" and compare != "<=":
                start = np.maximum(start, _first(len(c), lambda at, j: COMPARE[">=" if compare == "=" else compare](c[at] + most[j] + self.high[i][p], bound), size))
        for e, met in enumerate(self.next_met[i]):
            if not self.later[i][e]:
                place = int(np.argmax(met)) if met[-1] else size
                start = np.maximum(start, np.where(reduce(np.logical_or, (s.some[e][r] for s, r in zip(self.sides, rows))), 0, place))
        return start

    def _reached(self, rows: list[np.ndarray], i: int, ends: np.ndarray) -> np.ndarray:
        """Whether the sums can be met by what stands before the ends: one look, before the starts are searched."""
        ok, last = ends > 0, np.maximum(ends - 1, 0)
        for p, (compare, bound) in enumerate(self.compares):
            c = sum(s.sums[p][2][r] for s, r in zip(self.sides, rows))
            least, most = self.ahead[i][p]
            if compare != ">" and compare != ">=":
                ok &= COMPARE["<=" if compare == "=" else compare](c + least[last] + self.low[i][p], bound)
            if compare != "<" and compare != "<=":
                ok &= COMPARE[">=" if compare == "=" else compare](c + most[last] + self.high[i][p], bound)
        return ok

    def _grow(self, rows: list[np.ndarray]) -> None:
        """Join partial rows with the next relation, and go on with what that gives."""
        i = len(rows)
        if self.skip:
            can = self._possible(rows, i - 1)
            rows = [r[can] for r in rows]
        ends = self._ends(rows, i)
        can = self._reached(rows, i, ends) if self.skip else ends > 0
        rows, ends = [r[can] for r in rows], ends[can]
        starts = self._starts(rows, i) if self.skip else np.zeros(len(ends), dtype=np.int64)
        if i < self.n - 1:
            return self._widen(rows, starts, ends)
        hits, width = np.zeros(len(ends), dtype=np.int64), 16
        while True:
            # of strict scores the first k rows that one partial row gives are its best
            left = (starts < ends) & ((hits < self.limit) | (not self.strict))
            rows, starts, ends, hits = [r[left] for r in rows], starts[left], ends[left], hits[left]
            if not len(ends):
                return
            step = max(1, AT_ONCE // width)
            for a in range(0, len(ends), step):
                own = slice(a, a + step)
                part = [r[own] for r in rows]
                till = np.minimum(np.minimum(ends[own], starts[own] + width), self._ends(part, i))
                hits[own] += self._complete(part, starts[own], till)
            starts, width = starts + width, min(width * 4, AT_ONCE)
            ends = np.minimum(ends, self._ends(rows, i))

    def _spread(self, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which partial row, and which place, for every place from start to end."""
        sizes = np.maximum(ends - starts, 0)
        which = np.repeat(np.arange(len(sizes)), sizes)
        return which, np.arange(len(which)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + np.repeat(starts, sizes)

    def _widen(self, rows: list[np.ndarray], starts: np.ndarray, ends: np.ndarray) -> None:
        a, width = 0, AT_ONCE // 256
        while a < len(ends):
            # cut where the rows formed at once would be too many; one partial row at least
            upto = np.cumsum(np.maximum(ends[a:] - starts[a:], 0))
            b = a + max(1, int(np.searchsorted(upto, width, side="right")))
            part = [r[a:b] for r in rows]
            which, at = self._spread(starts[a:b], np.minimum(ends[a:b], self._ends(part, len(rows))))
            a, width = b, min(width * 4, AT_ONCE)
            if len(at):
                self._grow([*(r[which] for r in part), at])

    def _complete(self, rows: list[np.ndarray], starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Form rows of all relations, test them, keep the best; how many each partial row gave."""
        which, at = self._spread(starts, ends)
        whole = [*(r[which] for r in rows), at]
        ok = reduce(np.logical_and, (s.all[r] for s, r in zip(self.sides, whole)))
        for p, (compare, bound) in enumerate(self.compares):
            ok &= COMPARE[compare](sum(s.sums[p][2][r] for s, r in zip(self.sides, whole)), bound)
        for e in range(len(self.sides[0].some)):
            ok &= reduce(np.logical_or, (s.some[e][r] for s, r in zip(self.sides, whole)))
        good = np.flatnonzero(ok)
        whole = [r[good] for r in whole]
        if self.ordered and len(good):
            ids = [s.ids.take(pa.array(r)) for s, r in zip(self.sides, whole)]
            up = reduce(np.logical_and, (np.asarray(pa.compute.less(a, b)) for a, b in zip(ids, ids[1:])))
            good, whole = good[up], [r[up] for r in whole]
        scores = self.score.array([s.v[r] for s, r in zip(self.sides, whole)])
        self.found.add(scores, whole, [s.place[r] for s, r in zip(self.sides, whole)])
        return np.bincount(which[good], minlength=len(starts))
