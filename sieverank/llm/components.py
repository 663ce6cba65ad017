"""Connected components of an edge table, as alternating star contractions.

Every round is a pair of shuffles over the edges; nothing is gathered on the
driver but one count.  A vertex with many neighbours is handled by partial
aggregation before its rows meet.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import materialise


def _small_star(edges: DataFrame) -> DataFrame:
    """Attach each vertex's smaller neighbours to the least of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct()
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    kept = materialise(least, "cc-least")
    hung = down.join(kept, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
    return hung.union(kept.select("u", F.col("m").alias("v"))).distinct()


def _large_star(edges: DataFrame) -> DataFrame:
    """Attach each vertex's larger neighbours to the least one around it."""
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    kept = materialise(least, "cc-least")
    return both.where("v > u").join(kept, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def components(edges: DataFrame, left: str, right: str) -> DataFrame:
    """(vertex, root) of each vertex of ``edges``: root is the least id reachable.

    Rounds go on until the edges stay as they are.
    """
    now = materialise(
        edges.select(F.col(left).cast("long").alias("u"), F.col(right).cast("long").alias("v")).where("u <> v").distinct(),
        "cc-edges",
    )
    mark = None
    while True:
        now = materialise(_small_star(_large_star(now)), "cc-edges")
        seen = now.agg(F.count("*"), F.expr("bit_xor(xxhash64(u, v))"), F.sum(F.col("v").cast("decimal(38,0)"))).first()
        if seen == mark:
            break
        mark = seen
    roots = now.groupBy("u").agg(F.min("v").alias("root"))
    return roots.select(F.col("u").alias("vertex"), "root").union(
        now.select(F.col("v").alias("vertex"), F.col("v").alias("root")).distinct()
    )


def forest_roots(edges: DataFrame, child: str, parent: str) -> DataFrame:
    """(vertex, root) where each vertex has one parent at most and no path returns.

    Every round doubles the length of the paths that are cut short.
    """
    now = materialise(edges.select(F.col(child).alias("vertex"), F.col(parent).alias("root")), "climb")
    while True:
        above = now.select(F.col("vertex").alias("root"), F.col("root").alias("higher"))
        step = materialise(now.join(above, "root", "left").select("vertex", F.coalesce("higher", "root").alias("root"), F.col("higher").isNotNull().alias("moved")), "climb")
        now = step.drop("moved")
        if step.where("moved").isEmpty():
            break
    return materialise(now.union(now.select(F.col("root").alias("vertex"), "root").distinct()), "roots")
