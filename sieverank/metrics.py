"""Cost and accuracy measures, each as one small table."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from statistics import median

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .access import ranked, running_max
from .model import RankJoinQuery, RankJoinResult, feasible, join_all
from .plans import stepper
from .plans.one_pass import pruned_sides
from .storage import materialise


def timed(run: Callable[[], RankJoinResult], repeats: int = 3) -> float:
    """Median seconds of ``repeats`` runs after one that warms up."""
    run().df.collect()
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        run().df.collect()
        took.append(time.perf_counter() - began)
    return median(took)


#: Accesses that the measure of the stop looks at first.
FIRST_STEPS = 4096


def stop_steps(q: RankJoinQuery, prune: str = "none") -> DataFrame:
    """Closed form of the step at which the round-robin binary rank join stops.

    Under the corner bound a result is certain at the first step that has seen
    both its tuples and whose bound is down to its score; the stop is the k-th
    least of these.  One row: step, depth_1, depth_2 (lists of any length; with
    fewer than k results both are read to the end).  Values and ranks alone are
    needed, so the measure never simulates the accesses.

    Orders over all rows are kept in range partitions; only figures per
    partition and the k least steps meet in one task.  What a step is certain
    of depends on earlier accesses only, so rows are joined for the first
    ``FIRST_STEPS`` accesses, then four times as many, until the k-th is there.
    """
    if q.n != 2 or q.score.kind != "sum" or q.score.weights:
        raise ValueError("the closed form is for two relations and plain sums")
    sides = [materialise(ranked(q.narrow(i), [F.col("v").desc(), F.col("t")]), "ranked") for i in range(2)]
    sizes, first = zip(*(s.agg(F.count("*"), F.max("v")).first() for s in sides))
    total, short = sum(sizes), min(sizes)

    def step_of(i: int, place):
        """Step of the place-th access of list i: alternating, then the longer list alone."""
        return F.when(place <= short, 2 * place - (1 - i)).otherwise(place + short).cast("long")

    # after a step, the other list's last value is that of its access just before (or its first)
    def bound(i: int) -> DataFrame:
        """The bound after each access of list i."""
        here, other = sides[i], sides[1 - i]
        met = F.col("place") if i else F.greatest(F.col("place") - 1, F.lit(1))
        met = F.least(met, F.lit(sizes[1 - i]))
        wide = here.select("place", F.col("v").alias("own"), met.alias("at")).join(other.select(F.col("place").alias("at"), F.col("v").alias("theirs")), "at", "left")
        ended = [F.col("place") >= sizes[i], (F.col("place") - (0 if i else 1)) >= sizes[1 - i]]
        low = [
            F.when(ended[0], F.lit(float("-inf"))).otherwise(F.col("own").cast("double") + F.lit(first[1 - i])),
            F.when(ended[1], F.lit(float("-inf"))).otherwise(F.coalesce(F.col("theirs"), F.lit(first[1 - i])).cast("double") + F.lit(first[i])),
        ]
        return wide.select(step_of(i, F.col("place")).alias("step"), F.greatest(*low).alias("tau"))

    taus = bound(0).union(bound(1)) if all(sizes) else None
    whole = [s.drop("place") for s in sides] if prune == "none" else pruned_sides(q, prune)

    def stop_within(most: int) -> int | None:
        """The k-th least certain step, when it is among the first ``most``: no later access has a part in it."""
        near = [s.select("t", "place").where(step_of(i, F.col("place")) <= most) for i, s in enumerate(sides)]
        rows = feasible(q, join_all(q, [s.join(x, "t") for s, x in zip(whole, near)]), keep=["p1", "p2"])
        groups = rows.groupBy("score", F.greatest(step_of(0, F.col("p1")), step_of(1, F.col("p2"))).alias("ready")).count()
        if taus is None:
            when = groups.withColumn("certain", F.lit(total).cast("long"))
        else:
            # bounds fall with the step: one past the last step whose bound is too high for a score
            seen = taus.where(F.col("step") <= most)
            high = seen.select(F.col("tau").alias("value"), F.lit(1 if q.ties == "any" else 0).alias("kind"), "step", F.lit(None).cast("long").alias("ready"), F.lit(None).cast("long").alias("count"))
            asked = groups.select(F.col("score").cast("double").alias("value"), F.lit(1 - (1 if q.ties == "any" else 0)).alias("kind"), F.lit(None).cast("long").alias("step"), "ready", "count")
            placed = running_max(high.union(asked), [F.col("value").desc(), "kind"], "step", "last")
            when = placed.where("ready is not null").select(F.least(F.greatest("ready", F.coalesce("last", F.lit(0)) + 1), F.greatest("ready", F.lit(total))).alias("certain"), "count")
        least = when.where(F.col("certain") <= most).groupBy("certain").agg(F.sum("count").alias("n")).orderBy("certain").limit(max(1, q.k))
        # k rows at most
        counted = least.withColumn("upto", F.sum("n").over(Window.orderBy("certain").rowsBetween(Window.unboundedPreceding, 0)))
        return counted.where(F.col("upto") >= q.k).agg(F.min("certain")).first()[0]

    most, step = FIRST_STEPS, None
    while step is None:
        step = stop_within(min(most, total))
        if step is None and most >= total:
            step = total
        most *= 4
    left = -(-step // 2) if step <= 2 * short else short + (step - 2 * short if sizes[0] >= sizes[1] else 0)
    return q.relations[0].df.sparkSession.createDataFrame([(step, left, step - left)], "step long, depth_1 long, depth_2 long")


def pruned(spark: SparkSession, result: RankJoinResult) -> DataFrame:
    """Tuples that a plan by rounds, or the stepper, dropped: by filters, dominance, compaction, score floor."""
    found = result.stats.get("pruned_by") or result.stats["pruned"]
    return spark.createDataFrame([(kind, int(n)) for kind, n in found.items()], "kind string, n long")


def dominance_tests(spark: SparkSession, q: RankJoinQuery, prune: str = "dominance", choose: str = "round_robin", bound: str = "corner") -> DataFrame:
    """What the tuple-at-a-time plan did: accesses, candidates formed, dominance tests, tuples kept."""
    s = stepper.run(q, prune, choose, bound).stats
    return spark.createDataFrame([(s["sum_depths"], s["candidates"], s["dominance_tests"], sum(s["retained"]))], "accesses long, candidates long, dominance_tests long, retained long")


def spark_cost(spark: SparkSession, run: Callable[[], RankJoinResult]) -> dict:
    """Jobs, stages, and bytes read, shuffled and spilled by ``run`` and the collection of its result."""
    context = spark.sparkContext
    group = f"cost-{uuid.uuid4().hex}"
    context.setJobGroup(group, group)
    try:
        result = run()
        rows = len(result.df.collect())
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
    tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
    jobs = tracker.getJobIdsForGroup(group)
    stages = {s for j in jobs for s in tracker.getJobInfo(j).stageIds}
    out = {"rows": rows, "rounds": result.stats.get("rounds", 0), "jobs": len(jobs), "stages": 0, "input_bytes": 0, "shuffle_bytes": 0, "spilled_bytes": 0}
    for s in stages:
        try:
            data = store.lastStageAttempt(s)
        except Py4JJavaError:  # a stage that was skipped, or one of too many to remember
            continue
        if data.numCompleteTasks():
            out["stages"] += 1
            out["input_bytes"] += data.inputBytes()
            out["shuffle_bytes"] += data.shuffleWriteBytes()
            out["spilled_bytes"] += data.diskBytesSpilled()
    return out


def retained(q: RankJoinQuery) -> DataFrame:
    """Tuples of each relation: all, promising, and left by the skyband."""
    parts = []
    for i, (all_, some, few) in enumerate(zip((q.narrow(i) for i in range(q.n)), pruned_sides(q, "promising"), pruned_sides(q, "dominance"))):
        counts = [x.agg(F.count("*").alias(name)) for x, name in ((all_, "n_all"), (some, "n_promising"), (few, "n_skyband"))]
        parts.append(counts[0].crossJoin(counts[1]).crossJoin(counts[2]).withColumn("relation", F.lit(i + 1).cast("long")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select("relation", "n_all", "n_promising", "n_skyband")


def candidates(sides: list[DataFrame]) -> DataFrame:
    """Joined rows before the constraint is checked, from counts per key."""
    wide = None
    for i, s in enumerate(sides):
        c = s.groupBy("k").agg(F.count("*").alias(f"n{i}"))
        wide = c if wide is None else wide.join(c, "k")
    product = F.lit(1).cast("long")
    for i in range(len(sides)):
        product = product * F.col(f"n{i}")
    return wide.agg(F.coalesce(F.sum(product), F.lit(0)).alias("candidates"))


def value_difference(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """Per rank, (exact - approximate) / exact; null where either is missing or 0."""
    both = exact.select("rank", F.col("score").alias("exact")).join(approx.select("rank", F.col("score").alias("approx")), "rank", "left")
    return both.select("rank", "exact", "approx", ((F.col("exact") - F.col("approx")) / F.nullif("exact", F.lit(0))).alias("difference"))


def precision_recall(exact: DataFrame, approx: DataFrame) -> DataFrame:
    ids = [c for c in exact.columns if c.startswith("tid_")]
    e, a = exact.select(ids), approx.select(ids)
    hit = e.join(a, ids, "left_semi").agg(F.count("*").alias("hits"))
    sizes = e.agg(F.count("*").alias("n_exact")).crossJoin(a.agg(F.count("*").alias("n_approx")))
    return hit.crossJoin(sizes).select((F.col("hits") / F.nullif("n_approx", F.lit(0))).alias("precision"), (F.col("hits") / F.nullif("n_exact", F.lit(0))).alias("recall"))


def estimate_error(estimate: float, true: float) -> float:
    return abs(estimate - true) / true if true else float("nan")


def access_price(depths: list[int], prices: list[float]) -> float:
    """Cost of all accesses where relation i charges ``prices[i]`` for each."""
    return sum(d * p for d, p in zip(depths, prices))
