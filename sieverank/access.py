"""Sorted access: orders of pulling, value cuts, and the ranked layout."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .model import RankedRelation
from .storage import materialise


def round_robin(depths: list[int], ended: list[bool], contributions: list[float]) -> int:
    """The list after the last one pulled that has not ended, by least depth."""
    return min((d, i) for i, d in enumerate(depths) if not ended[i])[1]


def potential(depths: list[int], ended: list[bool], contributions: list[float]) -> int:
    """The list whose unseen tuples set the bound; least depth, then index, among equals."""
    return min((-contributions[i], d, i) for i, d in enumerate(depths) if not ended[i])[2]


@dataclass(frozen=True)
class Cuts:
    """Rows of a relation and descending values at which to stop reading."""

    rows: int
    values: list[float]


def cuts(side: DataFrame, first: int, growth: float = 4.0) -> Cuts:
    """Cuts whose expected depths grow from ``first`` by ``growth``; one job or two.

    The last cut is -infinity.  All rows equal to a cut lie above it, so every
    unseen value is strictly below.
    """
    rows = side.count()
    return Cuts(rows, [*_cut_values(side, "v", rows, first, growth), float("-inf")])


def _cut_values(df: DataFrame, value: str, rows: int, first: int, growth: float) -> list[float]:
    shares, depth = [], float(first)
    while depth < rows:
        shares.append(1 - depth / rows)
        depth *= growth
    if not shares:
        return []
    return list(dict.fromkeys(df.agg(F.percentile_approx(F.col(value).cast("double"), shares, 10000)).first()[0]))


def above(side: DataFrame, cut: float, before: float | None = None) -> DataFrame:
    """Rows with ``cut`` <= v < ``before``; plain comparisons that reach the scan."""
    if cut != float("-inf"):
        side = side.where(F.col("v") >= cut)
    return side if before is None else side.where(F.col("v") < before)


@dataclass(frozen=True)
class Bins:
    """Equal-width counts of a column."""

    low: float
    width: float
    counts: np.ndarray

    @property
    def total(self) -> float:
        return float(self.counts.sum())


@dataclass(frozen=True)
class RankedLayout:
    """A relation stored by descending value, in blocks that each fill a folder.

    Block sizes grow geometrically, so that a round of sorted access reads one
    block, by its path: blocks below the cut are neither listed nor opened.
    The index beside them (a few kilobytes) has each block's rows and least
    value, and counts of values and attributes by range.
    """

    path: str
    schema: T.StructType
    tid: str
    key: tuple[str, ...]
    value: str
    blocks: list[tuple[float, int]]
    bins: dict[str, Bins]
    known: dict[str, tuple[float | None, int]] = field(default_factory=dict)

    @property
    def rows(self) -> int:
        return sum(n for _, n in self.blocks)

    @property
    def cuts(self) -> Cuts:
        """Least value of each block; the last one has no limit."""
        return Cuts(self.rows, [*(low for low, _ in self.blocks[:-1]), float("-inf")])

    def block(self, spark: SparkSession, number: int) -> DataFrame:
        return self._read(spark, [number])

    def _read(self, spark: SparkSession, numbers: list[int]) -> DataFrame:
        paths = [f"{self.path}/rows/block={k}" for k in numbers if self.blocks[k][1]]
        return spark.read.schema(self.schema).parquet(*paths) if paths else spark.createDataFrame([], self.schema)

    def above(self, spark: SparkSession, cut: float) -> DataFrame:
        """Rows with values of ``cut`` at least, from the blocks that can hold any."""
        wanted = [k for k in range(len(self.blocks)) if not k or self.blocks[k - 1][0] > cut]
        return self._read(spark, wanted).where(F.col(self.value) >= cut)

    def keys(self, spark: SparkSession) -> DataFrame:
        """(key columns, top, rows): largest value and number of rows of each key."""
        return spark.read.parquet(f"{self.path}/keys")

    def relation(self, spark: SparkSession) -> RankedRelation:
        return RankedRelation(self._read(spark, list(range(len(self.blocks)))), self.tid, self.key if len(self.key) > 1 else self.key[0], self.value, self.known, layout=self)


def write_ranked(relation: RankedRelation, path: str, first: int = 4096, growth: float = 2.0, bins: int = 1024) -> RankedLayout:
    """Store a relation by descending value; the layout that reads it.

    Two jobs measure (ranges, then cuts and counts by range), one sorts and
    writes; inside a block, files and row groups cover narrow ranges of values.
    Rows without id or value are left out.
    """
    spark = relation.df.sparkSession
    value = relation.values[0] if len(relation.values) == 1 else "rank_value"
    df = relation.df.where(F.col(relation.tid).isNotNull() & relation.total.isNotNull())
    df = df if value in df.columns else df.withColumn(value, relation.total)
    numeric = [f.name for f in df.schema if isinstance(f.dataType, T.NumericType) and f.name not in (relation.tid, *relation.keys)]
    figures = [x for k, c in enumerate(numeric) for x in (F.min(c).alias(f"lo{k}"), F.max(c).alias(f"hi{k}"), F.count_if(F.col(c).isNull()).alias(f"nil{k}"))]
    seen = df.agg(F.count("*").alias("rows"), *figures).first()
    limits = _cut_values(df, value, seen["rows"], first, growth)

    block = F.lit(len(limits))
    for k in reversed(range(len(limits))):
        block = F.when(F.col(value) >= limits[k], k).otherwise(block)
    ranges = [(float(seen[f"lo{k}"] or 0), (float(seen[f"hi{k}"]) - float(seen[f"lo{k}"])) / bins or 1.0 if seen[f"lo{k}"] is not None else 1.0) for k in range(len(numeric))]
    places = [F.struct(F.lit(-1).alias("what"), block.cast("int").alias("at"))]
    for k, (c, (low, width)) in enumerate(zip(numeric, ranges)):
        places.append(F.when(F.col(c).isNotNull(), F.struct(F.lit(k).alias("what"), F.least(F.floor((F.col(c).cast("double") - low) / width), F.lit(bins - 1)).cast("int").alias("at"))))
    counted = df.select(F.explode(F.array_compact(F.array(*places))).alias("p")).groupBy("p").count().select("p.*", "count").collect()
    sizes, counts = [0] * (len(limits) + 1), [np.zeros(bins, dtype=np.int64) for _ in numeric]
    for what, at, n in counted:
        if what < 0:
            sizes[at] = n
        else:
            counts[what][at] = n

    placed = df.withColumn("block", block)
    placed.repartitionByRange(F.col("block"), F.col(value).desc()).sortWithinPartitions("block", F.col(value).desc()).write.mode("overwrite").partitionBy("block").parquet(f"{path}/rows")
    df.groupBy(*relation.keys).agg(F.max(value).alias("top"), F.count("*").alias("rows")).write.mode("overwrite").parquet(f"{path}/keys")
    index = {
        "schema": df.schema.jsonValue(), "tid": relation.tid, "key": relation.keys, "value": value, "blocks": list(zip([*limits, None], sizes)),
        "bins": {c: [low, width, x.tolist()] for c, (low, width), x in zip(numeric, ranges, counts)},
        "known": {c: [None if seen[f"lo{k}"] is None else float(seen[f"lo{k}"]), seen[f"nil{k}"]] for k, c in enumerate(numeric)},
    }
    spark.createDataFrame([(json.dumps(index),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/index")
    return open_ranked(spark, path)


def open_ranked(spark: SparkSession, path: str) -> RankedLayout:
    index = json.loads(spark.read.text(f"{path}/index", wholetext=True).first()[0])
    return RankedLayout(
        path, T.StructType.fromJson(index["schema"]), index["tid"], tuple(index["key"]), index["value"],
        [(float("-inf") if low is None else low, n) for low, n in index["blocks"]],
        {c: Bins(low, width, np.array(x, dtype=np.float64)) for c, (low, width, x) in index["bins"].items()}, {c: tuple(x) for c, x in index["known"].items()},
    )


def placed_by(df: DataFrame, by: list[Column], label: str = "placed") -> DataFrame:
    """``df`` written in range partitions of a global order, with each row's ``part``, ascending in that order.

    Written, not kept in memory: a repeated task must find rows where they were.
    """
    ranged = df.repartitionByRange(*by).withColumn("part", F.spark_partition_id())
    return materialise(ranged, label)


def ranked(df: DataFrame, by: list, number: str = "place") -> DataFrame:
    """``df`` numbered from 1 in a global order, without gathering it in one task.

    Range partitions are numbered inside and shifted by the counts before them,
    of which there is one per partition.
    """
    placed = placed_by(df, by, "ranked")
    counts = placed.groupBy("part").count()
    # one row per partition
    shift = counts.select("part", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("shift"))
    inside = F.row_number().over(Window.partitionBy("part").orderBy(*by))
    return placed.join(F.broadcast(shift), "part").withColumn(number, (inside + F.col("shift")).cast("long")).drop("part", "shift")


def running_max(df: DataFrame, by: list, column: str, out: str) -> DataFrame:
    """``df`` with the largest ``column`` among the rows up to each one, in a global order."""
    placed = placed_by(df, by, "running")
    tops = placed.groupBy("part").agg(F.max(column).alias("top"))
    # one row per partition
    before = tops.select("part", F.max("top").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    inside = F.max(column).over(Window.partitionBy("part").orderBy(*by).rowsBetween(Window.unboundedPreceding, 0))
    return placed.join(F.broadcast(before), "part").withColumn(out, F.greatest(inside, F.col("before"))).drop("part", "before")


def batches(side: DataFrame, found: Cuts) -> Iterator[tuple[float, DataFrame]]:
    before = None
    for cut in found.values:
        yield cut, above(side, cut, before)
        before = cut
