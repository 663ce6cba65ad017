"""Dominance between tuples of one relation, and per-key k-skybands.

A tuple may go when k others, each ahead of it in access order (value
descending, then id), share its key and are at least as good in every
coordinate of the constraint: any row it is in can be replaced by k better
ones.  It is enough to count among tuples that were kept themselves, because
whoever a dropped tuple beats is beaten by its k dominators too.
"""

from __future__ import annotations

import bisect

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .cluster import ship
from .model import RankJoinQuery


def coordinates(q: RankJoinQuery) -> tuple[list[Column], list[Column]]:
    """Columns where more is better, and columns that must be equal."""
    found = [t.coordinate(F.col(f"c{p}")) for p, t in enumerate(q.terms)]
    better = [c for kind, c in filter(None, found) if kind == "max"]
    same = [c for kind, c in filter(None, found) if kind == "same"]
    if not q.score.strict:
        better.append(-F.col("t"))
    return better, same


def survivors(values: np.ndarray, points: np.ndarray, limit: int, strict_values: bool = False) -> np.ndarray:
    """Which rows of one group stay, given in access order.

    ``points``: one row of coordinates per tuple.  ``strict_values``: only
    tuples of strictly larger value count as dominators.
    """
    keep = np.zeros(len(values), dtype=bool)
    if limit <= 0:
        return keep
    if points.shape[1] == 0 and not strict_values:
        keep[:limit] = True
        return keep
    if points.shape[1] == 1 and not strict_values:
        top: list[float] = []  # the best coordinates of kept tuples, ascending
        for r, c in enumerate(points[:, 0]):
            if len(top) < limit or top[0] < c:
                keep[r] = True
                bisect.insort(top, c)
                del top[: max(0, len(top) - limit)]
        return keep
    kept = np.empty_like(points)
    kept_values = np.empty(len(values), dtype=values.dtype)
    n = 0
    for r in range(len(values)):
        ahead = (kept[:n] >= points[r]).all(axis=1)
        if strict_values:
            ahead &= kept_values[:n] > values[r]
        if np.count_nonzero(ahead) < limit:
            keep[r] = True
            kept[n], kept_values[n] = points[r], values[r]
            n += 1
    return keep


def layers(values: np.ndarray, limit: int) -> np.ndarray:
    """Which of a group's rows, in access order, are in the first ``limit`` layers of one coordinate.

    A layer is what exceeds everything before it that no earlier layer took; a
    row in a later layer has ``limit`` rows ahead that are as good.  So the
    layers hold the skyband, and a little more.
    """
    keep, left = np.zeros(len(values), dtype=bool), np.arange(len(values))
    for _ in range(limit):
        own = values[left]
        ahead = np.maximum.accumulate(own)
        new = np.ones(len(own), dtype=bool)
        new[1:] = own[1:] > ahead[:-1]
        keep[left[new]] = True
        left = left[~new]
        if not len(left):
            break
    return keep


#: Parts that a key's rows are dealt to before the last step, rows that a task
#: reduces at once, and the input size up to which one task can hold any key.
SALTS, CHUNK, ONE_TASK = 16, 1 << 18, 32 << 20


def _salts(side: DataFrame) -> int:
    """None needed where the plan's own estimate says that all of the input fits one task."""
    size = side._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()
    return 1 if int(str(size)) <= ONE_TASK else SALTS


def k_skyband(q: RankJoinQuery, side: DataFrame, limit: int | None = None, ids: list[str] | None = None, salts: int | None = None) -> DataFrame:
    """``side`` without tuples that ``limit`` others of their key dominate.

    ``ids``: the columns that tell tuples of equal value apart, in order.  The
    skyband of a union lies inside the union of skybands, so every key's rows
    are reduced in ``salts`` parts, and what is left of them once more: a hot
    key, or the one key of a join without condition, is never met whole.
    """
    limit = q.limit if limit is None else limit
    ids = ids or ["t"]
    better, same = coordinates(q)
    included = q.ties == "include"
    if limit <= 0:
        return side.where("false")
    salts = salts or _salts(side)
    if not better or limit == 1 and len(better) == 1 and not included:
        salt = F.pmod(F.xxhash64(F.lit(7), *ids), F.lit(salts)).cast("int")
        few = _by_window(side.withColumn("salt", salt), ["k", *same, "salt"], better, limit, ids, included) if salts > 1 else side
        return _by_window(few, ["k", *same], better, limit, ids, included).select(side.columns)
    return _grouped(side, better, same, limit, included, ids, salts)


def _by_window(side: DataFrame, group: list, better: list[Column], limit: int, ids: list[str], included: bool) -> DataFrame:
    """Forms that windows can say: the first ``limit`` of a group, or whatever beats all before it."""
    window, order = Window.partitionBy(*group), [F.col("v").desc(), *ids]
    if not better:
        place = F.rank().over(window.orderBy(order[0])) if included else F.row_number().over(window.orderBy(*order))
        return side.withColumn("skip", place).where(F.col("skip") <= limit).drop("skip")
    ahead = F.max(better[0]).over(window.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1))
    return side.withColumns({"skip": ahead, "own": better[0]}).where(F.col("skip").isNull() | (F.col("skip") < F.col("own"))).drop("skip", "own")


def _grouped(side: DataFrame, better: list[Column], same: list[Column], limit: int, included: bool, ids: list[str], salts: int) -> DataFrame:
    """The general case, in Arrow steps: inside each task, per salted group, per group.

    A task holds ``CHUNK`` rows at a time and what they were reduced to.
    """
    ship(side.sparkSession)
    names = side.columns
    wide = side.withColumns({f"b{x}": c.cast("double") for x, c in enumerate(better)} | {f"s{x}": c.cast("double") for x, c in enumerate(same)})
    parts = ["k", *(f"s{x}" for x in range(len(same)))]
    wide = wide.withColumns({"group": F.xxhash64(*parts), "group_2": F.xxhash64(F.lit(1), *parts)})
    if salts > 1:
        wide = wide.withColumn("salt", F.pmod(F.xxhash64(F.lit(7), *ids), F.lit(salts)).cast("int"))
    points = [f"b{x}" for x in range(len(better))]

    def ordered(table: pa.Table) -> np.ndarray:
        """Rows by group, then access order."""
        keys = [table.column(c).to_numpy() for c in reversed(ids)]
        return np.lexsort((*keys, -table.column("v").to_numpy().astype(np.float64), table.column("group_2").to_numpy(), table.column("group").to_numpy()))

    def reduced(table: pa.Table) -> pa.Table:
        if not table.num_rows:
            return table
        order = ordered(table)
        hashed, again = (table.column(c).to_numpy()[order] for c in ("group", "group_2"))
        values = table.column("v").to_numpy()[order]
        at = np.column_stack([table.column(c).to_numpy() for c in points]).astype(np.float64)[order]
        bounds = [0, *(np.flatnonzero((hashed[1:] != hashed[:-1]) | (again[1:] != again[:-1])) + 1).tolist(), len(order)]
        keep = np.zeros(len(order), dtype=bool)
        for a, b in zip(bounds, bounds[1:]):
            own = slice(a, b)
            if len(points) == 1 and not included and b - a > 64:
                few = np.flatnonzero(layers(at[own, 0], limit)) + a
                keep[few[survivors(values[few], at[few], limit)]] = True
            else:
                keep[own] = survivors(values[own], at[own], limit, included)
        return table.take(pa.array(np.sort(order[keep])))

    def partial(batches):
        held: list[pa.RecordBatch] = []
        rows = 0
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows >= CHUNK:
                small = reduced(pa.Table.from_batches(held))
                if small.num_rows > CHUNK // 2:  # hardly anything goes: pass it on, the next step has all of the group
                    yield from small.to_batches()
                    held, rows = [], 0
                else:
                    held, rows = small.to_batches(), small.num_rows
        if held:
            yield from reduced(pa.Table.from_batches(held)).to_batches()

    def final(table: pa.Table) -> pa.Table:
        return reduced(table).select(names)

    small = wide.mapInArrow(partial, wide.schema)
    if salts > 1:
        small = small.groupBy("group", "group_2", "salt").applyInArrow(reduced, wide.schema)
    return small.groupBy("group", "group_2", *parts).applyInArrow(final, side.schema)
