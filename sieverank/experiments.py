"""The experiments: every algorithm on every workload, with the measures compared.

``runs`` are single cells (workload, algorithm, k), all with the same answer, so
that they share one SQL text.  The tables put measures beside each other.
"""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics, selectivity
from . import workloads as w
from .constraints import Term
from .oracle import top_k_sql
from .plans import top_k_join
from .plans.probabilistic import risk_sweep

WORKLOADS = ("w02", "w03", "w04", "w05", "w06", "w08")
#: Those that the table of measures covers: one, the other and two terms.
MEASURED = ("w02", "w03", "w04", "w06")
#: The compared algorithms, and the one-pass plan; the last of the first five at no risk.
ALGORITHMS = {
    "post_filter": ("post_filter", {}),
    "filters": ("rounds", {}),
    "sp": ("rounds_sp", {}),
    "asp": ("rounds_asp", {}),
    "risk0": ("probabilistic", {"eps": 0.0}),
    "one_pass": ("pushdown", {}),
}
RISKS = [0.001, 0.01, 0.05, 0.1, 0.2]
COLUMNS = {"tid", "j", "v", "a", "b"}


def cells() -> list[tuple[str, str, int]]:
    """All algorithms at k = 10; dominance pruning for other k."""
    out = [(name, algorithm, 10) for name in WORKLOADS for algorithm in ALGORITHMS]
    return out + [(name, "sp", k) for name in WORKLOADS for k in (1, 50)]


def run(spark: SparkSession, sf: str, name: str, algorithm: str, k: int):
    plan, opts = ALGORITHMS[algorithm]
    make = w.workload if plan == "pushdown" else w.stored
    return top_k_join(make(spark, sf, name, k), plan, **opts)


def _once(make: Callable) -> Callable:
    """``make`` run once per session and data: its rows, a few hundred, serve the checks made on them."""
    known: dict[tuple, list] = {}

    @functools.wraps(make)
    def run_once(spark: SparkSession, sf: str) -> DataFrame:
        key = (spark.sparkContext.applicationId, sf)
        if key not in known:
            df = make(spark, sf)
            known[key] = [df.collect(), df.schema]
        return spark.createDataFrame(*known[key])

    return run_once


@_once
def measures(spark: SparkSession, sf: str) -> DataFrame:
    """One row per workload and algorithm by rounds: rounds, accesses, tuples kept and dropped by kind."""
    rows = []
    for name in MEASURED:
        for algorithm in ("post_filter", "filters", "sp", "asp"):
            s = run(spark, sf, name, algorithm, 10).stats
            rows.append((name, algorithm, s["rounds"], s["sum_depths"], sum(s["retained"]), *(s["pruned_by"][x] for x in ("filter", "dominance", "compacted"))))
    return spark.createDataFrame(rows, "workload string, algorithm string, rounds long, accesses long, retained long, filtered long, dominated long, compacted long")


def orderings(spark: SparkSession, sf: str) -> DataFrame:
    """Whether the measures stand to each other as they must, one row per workload.

    Pruning never reads more; it keeps fewer tuples; the adaptive form keeps
    no more than the plain one.
    """
    m = measures(spark, sf).groupBy("workload").pivot("algorithm", ["post_filter", "filters", "sp", "asp"]).agg(F.first("accesses").alias("read"), F.first("retained").alias("kept"))
    return m.select(
        "workload", (F.col("sp_read") <= F.col("post_filter_read")).alias("reads_no_more"), (F.col("filters_kept") <= F.col("post_filter_kept")).alias("filters_keep_fewer"),
        (F.col("sp_kept") <= F.col("filters_kept")).alias("dominance_keeps_fewer"), (F.col("asp_kept") <= F.col("sp_kept")).alias("adaptive_keeps_fewer"),
    )


ORDERINGS_SQL = (
    "select * from (values " + ", ".join(f"('{x}', true, true, true, true)" for x in MEASURED) + ") t(workload, reads_no_more, filters_keep_fewer, dominance_keeps_fewer, adaptive_keeps_fewer)"
)


@_once
def risk_quality(spark: SparkSession, sf: str) -> DataFrame:
    """Relative value difference at each position, by workload and risk, with the accesses."""
    out = None
    for name in ("w02", "w03", "w04", "w05", "w06"):
        found = risk_sweep(w.stored(spark, sf, name, 10, 512), RISKS)
        for eps in RISKS:
            part = metrics.value_difference(found[0.0].df, found[eps].df)
            part = part.withColumns({"workload": F.lit(name), "eps": F.lit(eps), "sum_depths": F.lit(found[eps].stats["sum_depths"]).cast("long")})
            out = part if out is None else out.unionByName(part)
    return out


def risk_is_sound(spark: SparkSession, sf: str) -> DataFrame:
    """Of the answers at risk, per workload: none lies above the exact one, and less risk never reads less."""
    t = risk_quality(spark, sf).groupBy("workload", "eps").agg(F.min("difference").alias("least"), F.max("sum_depths").alias("depths"), F.count("exact").alias("n"), F.count("approx").alias("found"))
    return t.groupBy("workload").agg(
        F.coalesce(F.min("least") >= 0, F.lit(True)).alias("never_above"), F.bool_and(F.col("found") == F.col("n")).alias("k_rows"),
        (F.max(F.when(F.col("eps") == RISKS[-1], F.col("depths"))) <= F.max(F.when(F.col("eps") == RISKS[0], F.col("depths")))).alias("reads_less_at_risk"),
    )


RISK_SOUND_SQL = " union all ".join(
    f"select '{x}' as workload, true as never_above, true as k_rows, true as reads_less_at_risk where exists ({top_k_sql(w.relations_sql(x), [COLUMNS, COLUMNS], w.TEXTS[x], 1)})"
    for x in ("w02", "w03", "w04", "w05", "w06")
)


#: Terms whose share of joined rows is estimated and measured, by data set.
ESTIMATED = {
    "uniform": ["SUM(a) <= 44721", "SUM(a) >= 1900000", "MIN(a) <= 500", "MIN(a) >= 900000", "MAX(a) >= 999000", "MAX(a) <= 20000"],
    "prices": ["SUM(a) <= 3000000", "SUM(a) >= 19000000", "MIN(a) <= 200000", "MAX(a) >= 10400000"],
    "clicks": ["SUM(a) <= 300", "SUM(a) >= 30000", "MIN(a) <= 20", "MAX(a) >= 30000"],
}


def _data(spark: SparkSession, sf: str, data: str) -> list:
    if data == "uniform":
        return [w.uniform(spark, sf, s) for s in (1, 2)]
    return [w.line_items(spark, sf, f) for f in "RA"] if data == "prices" else [w.clicks(spark, sf, x) for x in ("click", "view")]


def _data_sql(data: str) -> list[str]:
    if data == "uniform":
        return [w.uniform_sql(s) for s in (1, 2)]
    return [w.line_items_sql(f) for f in "RA"] if data == "prices" else [w.clicks_sql(x) for x in ("click", "view")]


def estimates(spark: SparkSession, sf: str, data: str) -> DataFrame:
    """Per term, the closed form's share of joined rows, the measured share, and the relative error.

    Bounds are scaled by the attribute's measured range (uniform) or mean
    (exponential) over both relations.
    """
    from .model import RankJoinQuery

    rels = _data(spark, sf, data)
    both = rels[0].df.select("a").union(rels[1].df.select("a")).agg(F.min("a"), F.max("a"), F.avg("a")).first()
    q, rows = RankJoinQuery(rels, " AND ".join(ESTIMATED[data]), 1), []
    counts, joined = selectivity.pairs_by_term(q)
    for text, met, term in zip(ESTIMATED[data], counts, q.constraint.terms, strict=True):
        if data == "clicks":
            estimate = selectivity.exponential(term.aggregate, term.compare, term.bound, 2, 1 / both[2])
        else:
            estimate = selectivity.uniform(term.aggregate, term.compare, selectivity.normalise(term.aggregate, term.bound, both[0], both[1], 2), 2)
        true = met / joined
        rows.append((text, round(estimate, 9), round(true, 9), round(metrics.estimate_error(estimate, true), 6)))
    return spark.createDataFrame(rows, "term string, estimate double, share double, error double")


def estimates_sql(data: str) -> str:
    """The same with the closed forms for two relations written out."""
    x = "(b - {m} * lo) / cast(hi - lo as double)" if data != "clicks" else "b / mean"
    forms = {
        ("SUM", "<="): "pow({x}, 2) / 2" if data != "clicks" else "1 - exp(-{x}) * (1 + {x})",
        ("SUM", ">="): "pow(2 - {x}, 2) / 2" if data != "clicks" else "exp(-{x}) * (1 + {x})",
        ("MIN", "<="): "1 - pow(1 - {x}, 2)" if data != "clicks" else "1 - exp(-2 * {x})",
        ("MIN", ">="): "pow(1 - {x}, 2)" if data != "clicks" else "exp(-2 * {x})",
        ("MAX", ">="): "1 - pow({x}, 2)" if data != "clicks" else "1 - pow(1 - exp(-{x}), 2)",
        ("MAX", "<="): "pow({x}, 2)" if data != "clicks" else "pow(1 - exp(-{x}), 2)",
    }
    r, s = _data_sql(data)
    parts = []
    for text in ESTIMATED[data]:
        aggregate, compare, bound = text[:3], text.split()[1], text.split()[2]
        joined = {"SUM": "r.a + s.a", "MIN": "least(r.a, s.a)", "MAX": "greatest(r.a, s.a)"}[aggregate]
        own = x.format(m=2 if aggregate == "SUM" else 1).replace("b", bound, 1)
        parts.append(f"select '{text}' as term, {forms[aggregate, compare].format(x=f'({own})')} as e, (select avg(cast({joined} {compare} {bound} as int)) from r join s using (j)) as t from f")
    return (
        f"with r as {r}, s as {s}, f as (select min(a) as lo, max(a) as hi, avg(a) as mean from (select a from r union all select a from s)) "
        f"select term, round(e, 9) as estimate, round(t, 9) as share, round(abs(e - t) / t, 6) as error from ({' union all '.join(parts)})"
    )


def cost(spark: SparkSession, sf: str) -> DataFrame:
    """Jobs, rounds, bytes read, shuffled and spilled of w02 by rounds, and the share of the stored bytes that was read."""
    q = w.stored(spark, sf, "w02")
    rows = []
    for algorithm, (plan, opts) in list(ALGORITHMS.items())[:5]:
        c = metrics.spark_cost(spark, lambda: top_k_join(q, plan, **opts))
        rows.append((algorithm, *(int(c[x]) for x in ("rounds", "jobs", "stages", "input_bytes", "shuffle_bytes", "spilled_bytes"))))
    return spark.createDataFrame(rows, "algorithm string, rounds long, jobs long, stages long, input_bytes long, shuffle_bytes long, spilled_bytes long")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict[str, Callable] = {}
    for name, algorithm, k in cells():
        out[f"{name}_{algorithm}_k{k}"] = lambda spark, sf, n=name, a=algorithm, k=k: run(spark, sf, n, a, k).df
    for data in ESTIMATED:
        out[f"selectivity_{data}"] = lambda spark, sf, d=data: estimates(spark, sf, d)
    return out | {
        "experiment_measures": measures,
        "experiment_orderings": orderings,
        "experiment_spark_cost": cost,
        "workload_w07_quality": risk_quality,
        "workload_w07_sound": risk_is_sound,
    }


def oracle_sql() -> dict[str, str]:
    out = {f"{name}_{algorithm}_k{k}": top_k_sql(w.relations_sql(name), [COLUMNS, COLUMNS], w.TEXTS[name], k) for name, algorithm, k in cells()}
    return out | {f"selectivity_{d}": estimates_sql(d) for d in ESTIMATED} | {"experiment_orderings": ORDERINGS_SQL, "workload_w07_sound": RISK_SOUND_SQL}
