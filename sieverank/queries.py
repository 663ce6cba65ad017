"""Registered queries of the rank-join methods, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments, metrics, selectivity
from . import workloads as w
from .bounds import best_partials, cover
from .constraints import Term
from .dominance import k_skyband
from .filters import inspected, key_reduce, promising, remainder, score_floor
from .model import RankedRelation, RankJoinQuery
from .oracle import top_k_sql
from .outer import outer_top_k
from .plans import stepper, top_k_join
from .plans.one_pass import pruned_sides
from .score import Score

PLANS = {"brute": {}, "post_filter": {"first": 8192}, "pushdown": {}, "rounds_sp": {"first": 8192}, "rounds_asp": {"first": 8192}}
_LINE, _CLICK, _PART = {"tid", "j", "v", "a", "b", "c", "status"}, {"tid", "j", "v", "a"}, {"tid", "j", "v", "a", "credits", "category", "level"}
_UNIFORM = {"tid", "j", "v", "a", "b"}
_RA = [w.line_items_sql(f) for f in "RA"]
K = 10


def _query(text: str, make, k: int = K, plan: str = "pushdown", opts: dict | None = None, **more) -> Callable:
    return lambda spark, sf: top_k_join(RankJoinQuery(make(spark, sf), text, k, **more), plan, **(opts or {})).df


def _ra(spark: SparkSession, sf: str) -> list[RankedRelation]:
    return [w.line_items(spark, sf, f) for f in "RA"]


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    return top_k_join(w.one_term(spark, sf, "sum_le"), "pushdown").df


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict[str, Callable] = {}
    for name, text in w.ONE_TERM.items():
        for plan, opts in PLANS.items():
            out[f"crj_{name}_{plan}"] = _query(text, _ra, plan=plan, opts=opts)
    for name, (text, make, _, more) in _SHAPES.items():
        out[f"crj_{name}"] = _query(text, make, **more)
    out["crj_travel"] = lambda spark, sf: top_k_join(RankJoinQuery(w.travel_parts(spark, sf), "SUM(a) <= 18400", 2)).df
    out["crj_travel_stepper"] = lambda spark, sf: stepper.run(RankJoinQuery(w.travel_parts(spark, sf), w.TRAVEL, 2)).df.withColumn("score", F.col("score").cast("long"))
    out["crj_outer"] = lambda spark, sf: outer_top_k(RankJoinQuery(_documents_labels(spark, sf), "SUM(a) <= 1", K), "left").df
    out["crj_outer_full"] = lambda spark, sf: outer_top_k(RankJoinQuery(_documents_labels(spark, sf), "MAX(a) <= 0", K), "full").df
    out["crj_probabilistic_exact"] = _query("SUM(a) <= 900000", _ra, plan="probabilistic", opts={"eps": 0.0, "first": 8192})
    out["crj_probabilistic"] = _query("SUM(a) <= 900000", _ra, plan="probabilistic", opts={"eps": 0.05, "first": 256})
    out["crj_auto"] = _query("SUM(a) >= 19000000 AND SUM(b) >= 15", _ra, plan="auto")
    out["crj_negative_guarded"] = lambda spark, sf: top_k_join(inspected(RankJoinQuery(_accounts(spark, sf), "SUM(a) <= 100000", K)), inspect=False).df
    out["crj_remainder_plan"] = _query("SUM(a) >= 20000000", _ra, opts={"use_remainder": True, "reduce_keys": True})
    for name, (text, k) in _BANDS.items():
        out[f"skyband_{name}"] = lambda spark, sf, text=text, k=k: k_skyband(q := RankJoinQuery(_ra(spark, sf), text, k), promising(q, 0)).select(F.col("t").alias("tid"), F.col("k").alias("j"), "v")
    for name in ("sum_le", "min_ge", "max_le", "sum_eq", "max_eq"):
        out[f"promising_{name}"] = lambda spark, sf, name=name: promising(w.one_term(spark, sf, name), 0).select(F.col("t").alias("tid"), F.col("v"))
    out["remainder_filter"] = lambda spark, sf: remainder(q := w.one_term(spark, sf, "sum_ge"), [q.narrow(0), q.narrow(1)])[0].select(F.col("t").alias("tid"))
    out["remainder_negative"] = lambda spark, sf: remainder(q := RankJoinQuery([w.accounts(spark, sf, x) for x in ("customer", "supplier")], "SUM(a) <= -100000", K, signed=frozenset("a")), [q.narrow(0), q.narrow(1)])[0].select(F.col("t").alias("tid"))
    out["key_reduce"] = lambda spark, sf: key_reduce([(q := RankJoinQuery([w.parts(spark, sf, "PROMO"), w.parts(spark, sf, "STANDARD")], "", 1)).narrow(0), q.narrow(1)])[0].select(F.col("t").alias("tid"))
    out["score_floor"] = lambda spark, sf: score_floor(q := RankJoinQuery(_ra(spark, sf), "", 1), [q.narrow(0), q.narrow(1)], 99)[0].select(F.col("t").alias("tid"))
    out["stop_depth_post"] = lambda spark, sf: metrics.stop_steps(_clicks_query(spark, sf))
    out["stop_depth_sp"] = lambda spark, sf: metrics.stop_steps(_clicks_query(spark, sf), "dominance")
    out["stop_depth_any"] = lambda spark, sf: metrics.stop_steps(_clicks_query(spark, sf).with_(ties="any"))
    out["cover_bound"] = _cover_bound
    out["retained_sizes"] = lambda spark, sf: metrics.retained(w.one_term(spark, sf, "sum_ge", 3))
    out["join_candidates"] = lambda spark, sf: metrics.candidates([(q := w.one_term(spark, sf, "sum_le")).narrow(0), q.narrow(1)])
    out["candidates_after_pruning"] = lambda spark, sf: metrics.candidates(pruned_sides(w.one_term(spark, sf, "sum_le"), "promising"))
    out["quality_probabilistic"] = lambda spark, sf: metrics.value_difference(flagship(spark, sf), queries()["crj_probabilistic"](spark, sf))
    out["sel_join"] = lambda spark, sf: spark.range(1).select(F.round(F.lit(selectivity.join_selectivity([(q := RankJoinQuery(_ra(spark, sf), "", 1)).narrow(0), q.narrow(1)])), 9).alias("selectivity"))
    out["sel_sampled"] = lambda spark, sf: spark.range(1).select(F.lit(selectivity.sampled_selectivity(w.one_term(spark, sf, "sum_ge"))).alias("selectivity"))
    out["sel_empirical"] = lambda spark, sf: spark.range(1).select(F.lit(selectivity.empirical(Term("SUM", "a", "<=", 44721), [selectivity.value_histogram(w.uniform(spark, sf, s).df, "a") for s in (1, 2)])).alias("selectivity"))
    out["partner_sets"] = lambda spark, sf: spark.range(1).select(F.lit(selectivity.partner_sets(0, [40.0, 40.0], [selectivity.value_histogram(w.line_items(spark, sf, f).df.withColumn("v", F.col("v")), bins=49) for f in "RA"], 80.0)).cast("long").alias("sets"))
    out |= _more() | experiments.queries()
    out["access_price"] = lambda spark, sf: metrics.stop_steps(_clicks_query(spark, sf)).select((F.col("depth_1") * 3 + F.col("depth_2") * 2).alias("price"))
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for name, text in w.ONE_TERM.items():
        for plan in PLANS:
            out[f"crj_{name}_{plan}"] = top_k_sql(_RA, [_LINE, _LINE], text, K)
    for name, (text, _, sql, more) in _SHAPES.items():
        out[f"crj_{name}"] = sql(text)
    travel = [w.parts_sql(x) for x in w.TRAVEL_PARTS]
    out["crj_travel"] = top_k_sql(travel, [_PART, _PART], "SUM(a) <= 18400", 2)
    out["crj_travel_stepper"] = top_k_sql(travel, [_PART, _PART], w.TRAVEL, 2)
    docs, labels = "(select doc_id as tid, doc_id as j, n_chars as v from documents)", "(select doc_id as tid, doc_id as j, cast(quality * 1000 as bigint) as v, cast(toxic as bigint) as a from labels)"
    outer = "with l as {d}, r as {s} select row_number() over (order by score desc, tid_1, tid_2) as rank, * from (select coalesce(l.v, 0) + coalesce(r.v, 0) as score, l.tid as tid_1, r.tid as tid_2 from l {how} join r using (j) where {c}) order by 1 limit 10"
    out["crj_outer"] = outer.format(d=docs, s=labels, how="left", c="coalesce(r.a, 0) <= 1")
    out["crj_outer_full"] = outer.format(d=docs, s=labels, how="full", c="coalesce(r.a <= 0, true)")
    out["crj_probabilistic_exact"] = top_k_sql(_RA, [_LINE, _LINE], "SUM(a) <= 900000", K)
    out["crj_auto"] = top_k_sql(_RA, [_LINE, _LINE], "SUM(a) >= 19000000 AND SUM(b) >= 15", K)
    accounts = [w.accounts_sql(x) for x in ("customer", "supplier")]
    out["crj_negative_guarded"] = top_k_sql(accounts, [_CLICK, _CLICK], "SUM(a) <= 100000", K)
    out["crj_remainder_plan"] = top_k_sql(_RA, [_LINE, _LINE], "SUM(a) >= 20000000", K)
    for name, (text, k) in _BANDS.items():
        out[f"skyband_{name}"] = _BAND_SQL[name].format(r=_RA[0], k=k)
    single = {"sum_le": "a <= 900000", "min_ge": "a >= 9500000", "max_le": "a <= 700000", "sum_eq": "b <= 3", "max_eq": "b <= 2"}
    out |= {f"promising_{n}": f"select tid, v from {_RA[0]} where {c}" for n, c in single.items()}
    out["remainder_filter"] = f"with r as {_RA[0]}, s as {_RA[1]} select distinct r.tid from r join s using (j) where r.a + s.a >= 20000000"
    out["remainder_negative"] = f"with r as {accounts[0]}, s as {accounts[1]} select distinct r.tid from r join s using (j) where r.a + s.a <= -100000"
    out["key_reduce"] = f"with r as {w.parts_sql('PROMO')}, s as {w.parts_sql('STANDARD')} select tid from r where j in (select j from s)"
    out["score_floor"] = f"with r as {_RA[0]}, s as {_RA[1]} select tid from r where exists (select 1 from s where s.j = r.j and s.v + r.v >= 99)"
    for name, compare in (("post", "<"), ("sp", "<"), ("any", "<=")):
        out[f"stop_depth_{name}"] = _stop_sql("t.tau " + compare + " x.score")
    out["access_price"] = f"select depth_1 * 3 + depth_2 * 2 as price from ({_stop_sql('t.tau < x.score')})"
    r, s = _RA
    out["cover_bound"] = f"with r as {r}, s as {s} select cast(greatest(40 + 40, (select max(v) from r where v >= 40) + 40, (select max(v) from s where v >= 40) + 40) as double) as bound"
    band = "select {i} as relation, (select count(*) from {r}) as n_all, (select count(*) from {r}) as n_promising, (select count(*) from ({b})) as n_skyband"
    out["retained_sizes"] = " union all ".join(band.format(i=i, r=x, b=_BAND_SQL["sum_ge"].format(r=x, k=3).replace("9000000", "20000000")) for i, x in enumerate(_RA, 1))
    out["join_candidates"] = f"with r as {r}, s as {s} select count(*) as candidates from r join s using (j)"
    out["candidates_after_pruning"] = f"with r as {r}, s as {s} select count(*) as candidates from r join s using (j) where r.a <= 900000 and s.a <= 900000"
    out["sel_join"] = f"with r as {r}, s as {s} select round((select count(*) from r join s using (j)) / cast((select count(*) from r) * (select count(*) from s) as double), 9) as selectivity"
    out["partner_sets"] = f"select count(*) as sets from {s} where v + 1 >= 80 - 40"
    return out | _more_sql() | experiments.oracle_sql()


def _clicks_query(spark: SparkSession, sf: str) -> RankJoinQuery:
    return RankJoinQuery([w.clicks(spark, sf, x) for x in ("click", "view")], "SUM(a) <= 2000", 5)


def _stop_sql(certain: str) -> str:
    """The stop by its definition: every step's bound, every result's first certain step."""
    r, s = w.clicks_sql("click"), w.clicks_sql("view")
    return f"""
with r as (select *, row_number() over (order by v desc, tid) as p from {r} where j is not null), s as (select *, row_number() over (order by v desc, tid) as p from {s} where j is not null),
n as (select (select count(*) from r) as nr, (select count(*) from s) as ns, (select max(v) from r) as fr, (select max(v) from s) as fs),
rs as (select *, case when p <= least(nr, ns) then 2 * p - 1 else p + least(nr, ns) end as step from r, n),
ss as (select *, case when p <= least(nr, ns) then 2 * p else p + least(nr, ns) end as step from s, n),
steps as (select unnest(generate_series(1, nr + ns)) as m, fr, fs, nr, ns from n),
t as (select m, greatest(case when count(rs.p) over w = steps.nr then -1e18 else coalesce(min(rs.v) over w, steps.fr) + steps.fs end, case when count(ss.p) over w = steps.ns then -1e18 else coalesce(min(ss.v) over w, steps.fs) + steps.fr end) as tau
  from steps left join rs on rs.step = m left join ss on ss.step = m window w as (order by m rows unbounded preceding)),
drops as (select tau, min(m) as m from t group by tau),
x as (select rs.v + ss.v as score, greatest(rs.step, ss.step) as ready from rs join ss using (j) where rs.a + ss.a <= 2000),
c as (select greatest(ready, coalesce((select min(t.m) from drops t where {certain}), (select nr + ns from n))) as step from x),
stop as (select coalesce((select step from (select step, row_number() over (order by step) as i from c) where i = 5), (select nr + ns from n)) as step)
select cast(step as bigint) as step, cast((select count(*) from rs where rs.step <= stop.step) as bigint) as depth_1, cast((select count(*) from ss where ss.step <= stop.step) as bigint) as depth_2 from stop
"""


def _cover_bound(spark: SparkSession, sf: str) -> DataFrame:
    sides = [q.narrow(i).where("v >= 40") for q in [RankJoinQuery(_ra(spark, sf), "", 1)] for i in range(2)]
    return spark.range(1).select(F.lit(float(cover(Score(), best_partials(Score(), sides), [40, 40]))).alias("bound"))


def _documents_labels(spark: SparkSession, sf: str) -> list[RankedRelation]:
    docs = w.table(spark, sf, "documents").select(F.col("doc_id").alias("tid"), F.col("doc_id").alias("j"), F.col("n_chars").alias("v"))
    labels = w.table(spark, sf, "labels").select(F.col("doc_id").alias("tid"), F.col("doc_id").alias("j"), (F.col("quality") * 1000).cast("long").alias("v"), F.col("toxic").cast("long").alias("a"))
    return [RankedRelation(docs), RankedRelation(labels)]


def _chain(spark: SparkSession, sf: str) -> list[RankedRelation]:
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    customer = w.table(spark, sf, "customer").select(F.col("c_custkey").alias("tid"), F.lit(0).alias("j"), cents("c_acctbal").alias("v"), F.col("c_custkey").alias("cust"))
    orders = w.table(spark, sf, "orders").select(F.col("o_orderkey").alias("tid"), F.lit(0).alias("j"), cents("o_totalprice").alias("v"), F.col("o_custkey").alias("cust"), F.col("o_orderkey").alias("ord"))
    lines = w.line_items(spark, sf, "R").df.withColumn("ord", F.floor(F.col("tid") / 1000000000)).withColumn("q", F.col("v")).withColumn("v", F.col("a")).drop("a")
    return [RankedRelation(customer), RankedRelation(orders), RankedRelation(lines)]


_CHAIN_SQL = [
    "(select c_custkey as tid, 0 as j, cast(round(c_acctbal * 100) as bigint) as v, c_custkey as cust from customer)",
    "(select o_orderkey as tid, 0 as j, cast(round(o_totalprice * 100) as bigint) as v, o_custkey as cust, o_orderkey as ord from orders)",
    f"(select tid, j, a as v, b, c, v as q, tid // 1000000000 as ord from {_RA[0]})",
]


def _pages_items(spark: SparkSession, sf: str) -> list[RankedRelation]:
    """No key: hosts of pages against benchmark items, by lengths."""
    pages = w.table(spark, sf, "pages").select(F.col("page_id").alias("tid"), F.lit(None).cast("int").alias("j"), F.length("html").cast("long").alias("v"), F.regexp_count("html", F.lit("<a ")).cast("long").alias("a"))
    items = w.table(spark, sf, "benchmark").select(F.col("item_id").alias("tid"), F.lit(None).cast("int").alias("j"), F.length("text").cast("long").alias("v"), F.lit(1).cast("long").alias("a"))
    return [RankedRelation(pages), RankedRelation(items)]


_ITEMS_SQL = [
    "(select page_id as tid, 0 as j, length(html) as v, cast(len(regexp_extract_all(html, '<a ')) as bigint) as a from pages)",
    "(select item_id as tid, 0 as j, length(text) as v, cast(1 as bigint) as a from benchmark)",
]
_NEGATIVE = dict(signed=frozenset("a"))


def _two(make: Callable[[SparkSession, str], RankedRelation]):
    return lambda spark, sf: [make(spark, sf)] * 2


def _sql(relations, columns, **more):
    return lambda text: top_k_sql(relations, [columns] * len(relations) if isinstance(columns, set) else columns, text, K, **more)


#: name: constraint, relations, SQL, further parameters of the query
_SHAPES = {
    "two_pac_mixed": ("SUM(a) >= 19000000 AND SUM(b) <= 4", _ra, _sql(_RA, _LINE), {}),
    "two_pac_monotone": ("SUM(a) >= 19000000 AND SUM(b) >= 17", _ra, _sql(_RA, _LINE), {}),
    "predicate_pac": ("SUM(a WHERE b >= 5) <= 900000 AND MIN(c WHERE status = 'O') >= 2", _ra, _sql(_RA, _LINE), {}),
    "avg_predicate": ("AVG(a WHERE b >= 5) <= 300000", _ra, _sql(_RA, _LINE), {}),
    "travel_scaled": ("SUM(a) <= 18400 AND MAX(a) <= 9300", lambda s, d: [w.parts(s, d, x) for x in ("PROMO", "STANDARD")], _sql([w.parts_sql(x) for x in ("PROMO", "STANDARD")], _PART), {}),
    "courses2": ("SUM(credits WHERE category = 'PROMO') >= 40 AND MIN(level) >= 3 AND SUM(credits WHERE level = 3) <= 30", _two(w.parts), _sql([w.parts_sql()] * 2, _PART), {}),
    "combination": ("SUM(credits) >= 60 AND MIN(level) >= 3", _two(w.parts), _sql([w.parts_sql()] * 2, _PART, extra="r1.tid < r2.tid"), {"combination": True}),
    "courses3": ("SUM(credits WHERE category = 'PROMO') >= 75 AND MIN(level) >= 6 AND SUM(credits WHERE level = 6) <= 60", lambda s, d: [w.parts(s, d)] * 3, _sql([w.parts_sql()] * 3, _PART), {}),
    "three_way": ("SUM(a) <= 30000", lambda s, d: [w.uniform(s, d, x) for x in (1, 2, 3)], _sql([w.uniform_sql(x) for x in (1, 2, 3)], _UNIFORM), {}),
    "chain": ("SUM(q) <= 2", _chain, _sql(_CHAIN_SQL, [{"tid", "v", "cust"}, {"tid", "v", "cust", "ord"}, {"tid", "v", "b", "c", "q", "ord"}], links=[("cust", "cust"), ("ord", "ord")]), {"on": [("cust", "cust"), ("ord", "ord")]}),
    "cross": ("SUM(a) <= 5", _pages_items, _sql(_ITEMS_SQL, _CLICK, on="none"), {"on": None}),
    "ties": ("SUM(a) <= 900000", _ra, _sql(_RA, _LINE, ties=True), {"ties": "include"}),
    "negative": ("SUM(a) <= 100000", lambda s, d: [w.accounts(s, d, x) for x in ("customer", "supplier")], _sql([w.accounts_sql(x) for x in ("customer", "supplier")], _CLICK), _NEGATIVE),
    "weighted": ("SUM(a) <= 900000", _ra, _sql(_RA, _LINE, score="2 * r1.v + 3 * r2.v"), {"score": Score("sum", (2, 3))}),
    "score_min": ("SUM(a) <= 900000", _ra, _sql(_RA, _LINE, score="least(r1.v, r2.v)"), {"score": Score("min")}),
    "score_max": ("SUM(a) <= 900000", _ra, _sql(_RA, _LINE, score="greatest(r1.v, r2.v)"), {"score": Score("max")}),
    "score_product": ("SUM(a) <= 900000", _ra, _sql(_RA, _LINE, score="r1.v * r2.v"), {"score": Score("product")}),
    "exponential": ("SUM(a) <= 300", lambda s, d: [w.clicks(s, d, x) for x in ("click", "view")], _sql([w.clicks_sql(x) for x in ("click", "view")], _CLICK), {}),
    "exponential_min": ("MIN(a) <= 20", lambda s, d: [w.clicks(s, d, x) for x in ("click", "view")], _sql([w.clicks_sql(x) for x in ("click", "view")], _CLICK), {}),
}

_BANDS = {"sum_ge": ("SUM(a) >= 9000000", 3), "sum_le": ("SUM(a) <= 9000000", 1), "sum_eq": ("SUM(b) = 3", 2), "min_le": ("MIN(a) <= 2000000", 3), "max_ge": ("MAX(a) >= 9000000", 2), "two": ("SUM(a) >= 9000000 AND SUM(b) <= 8", 2)}
_BAND = "with r as {{r}}, p as (select *{coords} from r where {keep}) select x.tid, x.j, x.v from p x where (select count(*) from p y where y.j = x.j{same} and (y.v > x.v or (y.v = x.v and y.tid < x.tid)){better}) < {{k}}"
_BAND_SQL = {
    "sum_ge": _BAND.format(coords=", least(a, 9000000) as q", keep="true", same="", better=" and y.q >= x.q"),
    "sum_le": _BAND.format(coords=", -a as q", keep="a <= 9000000", same="", better=" and y.q >= x.q"),
    "sum_eq": _BAND.format(coords="", keep="b <= 3", same=" and y.b = x.b", better=""),
    "min_le": _BAND.format(coords=", cast(a <= 2000000 as int) as q", keep="true", same="", better=" and y.q >= x.q"),
    "max_ge": _BAND.format(coords=", cast(a >= 9000000 as int) as q", keep="true", same="", better=" and y.q >= x.q"),
    "two": _BAND.format(coords=", least(a, 9000000) as q, -b as u", keep="b <= 8", same="", better=" and y.q >= x.q and y.u >= x.u"),
}


def _accounts(spark: SparkSession, sf: str) -> list[RankedRelation]:
    return [w.accounts(spark, sf, x) for x in ("customer", "supplier")]


def _labelled(spark: SparkSession, sf: str) -> list[RankedRelation]:
    """Documents by language with their quality, null where nobody labelled them; every second one on either side."""
    docs, labels = w.table(spark, sf, "documents"), w.table(spark, sf, "labels")
    df = docs.join(labels, "doc_id", "left").select(F.col("doc_id").alias("tid"), F.col("lang").alias("j"), F.col("n_chars").alias("v"), (F.col("quality") * 10).cast("long").alias("a"))
    return [RankedRelation(df.where(F.col("tid") % 2 == x)) for x in (0, 1)]


def _star(spark: SparkSession, sf: str) -> list[RankedRelation]:
    """Customers, suppliers and orders of one nation; balances may be negative."""
    orders = w.table(spark, sf, "orders").join(w.table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    cents = F.round(F.col("o_totalprice") * 100).cast("long")
    return [*_accounts(spark, sf), RankedRelation(orders.select(F.col("o_orderkey").alias("tid"), F.col("c_nationkey").cast("long").alias("j"), cents.alias("v"), cents.alias("a")))]


def _low(spark: SparkSession, sf: str) -> list[RankedRelation]:
    return [RankedRelation(w.uniform(spark, sf, x).df.where("a <= 60000")) for x in (1, 2, 3, 4)]


def _course_copies(spark: SparkSession, sf: str, copies: int) -> list[RankedRelation]:
    return [RankedRelation(w.parts(spark, sf, "PROMO").df.where("level >= 8"))] * copies


def _small_parts(spark: SparkSession, sf: str) -> list[RankedRelation]:
    return [RankedRelation(w.parts(spark, sf, x).df.where("level <= 4")) for x in ("PROMO", "STANDARD")]


def _clicked(text: str, plan: str, **opts) -> Callable:
    return lambda spark, sf: top_k_join(RankJoinQuery([w.clicks(spark, sf, x) for x in ("click", "view")], text, K), plan, **opts).df


def _cut_quality(spark: SparkSession, sf: str, measure) -> DataFrame:
    """An answer that reads only values of 47 and more, against the exact one."""
    exact, q = flagship(spark, sf), w.one_term(spark, sf, "sum_le")
    cut = q.with_(relations=[RankedRelation(r.df.where("v >= 47")) for r in q.relations])
    return measure(exact, top_k_join(cut).df)


def _sound(spark: SparkSession, sf: str) -> DataFrame:
    """The answer at risk: its rows, those that join and satisfy, and whether none is above the exact answer."""
    from .model import feasible, join_all

    q = inspected(w.one_term(spark, sf, "sum_le"))
    found, exact = top_k_join(q, "probabilistic", eps=0.05, first=256).df, flagship(spark, sf)
    # k rows at most: of each relation only their own tuples are joined again
    own = [promising(q, i).join(F.broadcast(found.select(F.col(f"tid_{i + 1}").alias("t")).distinct()), "t", "left_semi") for i in range(2)]
    real = found.join(feasible(q, join_all(q, own)), ["score", "tid_1", "tid_2"], "left_semi")
    gap = metrics.value_difference(exact, found).agg(F.coalesce(F.min("difference") >= 0, F.lit(True)).alias("never_above"))
    return found.agg(F.count("*").alias("n_rows")).crossJoin(real.agg(F.count("*").alias("n_real"))).crossJoin(gap)


def _chance(spark: SparkSession, sf: str) -> DataFrame:
    """Partner sets from a table's histogram, the join's share from counts by key, and the chance that some set is better."""
    q = RankJoinQuery(_ra(spark, sf), "", 1)
    share = selectivity.join_selectivity([q.narrow(0), q.narrow(1)])
    sets = selectivity.partner_sets(0, [40.0, 40.0], [selectivity.value_histogram(q.narrow(i), bins=49) for i in range(2)], 89.0)
    return spark.createDataFrame([(int(sets), round(share, 9), round(selectivity.exceed_prob(share / 100, sets), 6))], "sets long, share double, chance double")


_SCORES = {
    "weighted": (Score("sum", (2, 3)), "2 * r1.v + 3 * r2.v"),
    "min": (Score("min"), "least(r1.v, r2.v)"),
    "max": (Score("max"), "greatest(r1.v, r2.v)"),
    "product": (Score("product"), "r1.v * r2.v"),
}
_NEGATIVE_TEXTS = {"sum_le": "SUM(a) <= 100000", "sum_ge": "SUM(a) >= 1500000", "avg_le": "AVG(a) <= 20000", "mixed": "SUM(a) <= 0 AND MIN(a) >= -90000"}
_COURSES = "SUM(credits WHERE category = 'PROMO') >= 100 AND MIN(level) >= 8 AND SUM(credits WHERE level = 8) <= 150"


def _more() -> dict[str, Callable]:
    out: dict[str, Callable] = {}
    for name, text in _NEGATIVE_TEXTS.items():
        for plan in ("pushdown", "auto", "rounds_sp"):
            out[f"crj_negative_{name}_{plan}"] = _query(text, _accounts, plan=plan)
    for name, (score, _) in _SCORES.items():
        out[f"crj_probabilistic_{name}"] = _query("SUM(a) <= 900000", _ra, plan="probabilistic", opts={"eps": 0.0, "first": 1024}, score=score)
    for plan in ("brute", "pushdown", "rounds_sp"):
        out[f"crj_avg_nulls_{plan}"] = _query("AVG(a) <= 4", _labelled, plan=plan)
    for name in ("sum_le", "sum_ge", "min_le", "max_ge"):
        out[f"crj_{name}_promising"] = _query(w.ONE_TERM[name], _ra, opts={"prune": "promising"})
    out["crj_floor"] = _query("SUM(a) <= 900000", _ra, opts={"floor": 0.1})
    out["crj_floor_rounds"] = _query("SUM(a) <= 900000", _ra, plan="rounds_sp", opts={"first": 1024, "floor": True})
    out["crj_ties_rounds"] = _query("SUM(a) <= 900000", _ra, plan="rounds_sp", opts={"first": 1024}, ties="include")
    out["crj_struct_key"] = _query("SUM(a) <= 900000", lambda s, f: [RankedRelation(r.df, key=("j", "status")) for r in _ra(s, f)])
    out["crj_two_values"] = _query("SUM(a) <= 900000", lambda s, f: [RankedRelation(r.df, value=("v", "b")) for r in _ra(s, f)])
    out["crj_star"] = _query("SUM(a) <= 30000000 AND MIN(a) <= 0", _star)
    out["crj_four_way"] = _query("SUM(a) <= 60000", _low)
    out["crj_four_way_partial_rows"] = _query("SUM(a) <= 60000", _low, plan="multiway")
    out["crj_four_way_rounds"] = _query("SUM(a) <= 60000", _low, plan="rounds_sp", opts={"first": 128})
    out["crj_courses8"] = _query(_COURSES, lambda s, f: _course_copies(s, f, 8), plan="multiway", k=5)
    out["crj_courses4"] = _query(_COURSES, lambda s, f: _course_copies(s, f, 4), plan="multiway", k=5)
    out["crj_courses8_all"] = _query("SUM(credits WHERE category = 'PROMO') >= 75 AND MIN(level) >= 3 AND SUM(credits WHERE level = 3) <= 60", lambda s, f: [w.parts(s, f)] * 8, plan="multiway", k=5)
    for choose in ("round_robin", "potential"):
        for bound in ("corner", "cover"):
            out[f"crj_stepper_{choose}_{bound}"] = lambda spark, sf, c=choose, b=bound: stepper.run(RankJoinQuery(_small_parts(spark, sf), "SUM(a) <= 18400", 5), "dominance", c, b).df.withColumn("score", F.col("score").cast("long"))
    out["stepper_work"] = lambda spark, sf: metrics.dominance_tests(spark, RankJoinQuery(w.travel(spark), "SUM(a) <= 200", 2, ties="any"), "none")
    out["quality_cut"] = lambda spark, sf: _cut_quality(spark, sf, metrics.value_difference).select("rank", F.round("difference", 9).alias("difference"))
    out["precision_recall_cut"] = lambda spark, sf: _cut_quality(spark, sf, metrics.precision_recall)
    out["crj_probabilistic_sound"] = _sound
    out["exceed_chance"] = _chance
    return out


def _more_sql() -> dict[str, str]:
    accounts = [w.accounts_sql(x) for x in ("customer", "supplier")]
    line = lambda **more: top_k_sql(_RA, [_LINE, _LINE], "SUM(a) <= 900000", K, **more)
    out = {f"crj_negative_{n}_{plan}": top_k_sql(accounts, [_CLICK, _CLICK], t, K) for n, t in _NEGATIVE_TEXTS.items() for plan in ("pushdown", "auto", "rounds_sp")}
    out |= {f"crj_probabilistic_{n}": line(score=sql) for n, (_, sql) in _SCORES.items()}
    labelled = "(select doc_id as tid, lang as j, n_chars as v, cast(quality * 10 as bigint) as a from documents left join labels using (doc_id) where doc_id % 2 = {x})"
    out |= {f"crj_avg_nulls_{p}": top_k_sql([labelled.format(x=x) for x in (0, 1)], [_CLICK, _CLICK], "AVG(a) <= 4", K) for p in ("brute", "pushdown", "rounds_sp")}
    out |= {f"crj_{n}_promising": top_k_sql(_RA, [_LINE, _LINE], w.ONE_TERM[n], K) for n in ("sum_le", "sum_ge", "min_le", "max_ge")}
    out |= {"crj_floor": line(), "crj_floor_rounds": line(), "crj_ties_rounds": line(ties=True)}
    out["crj_struct_key"] = line(extra="r1.status = r2.status")
    out["crj_two_values"] = line(score="r1.v + r1.b + r2.v + r2.b")
    orders = "(select o_orderkey as tid, cast(c_nationkey as bigint) as j, cast(round(o_totalprice * 100) as bigint) as v, cast(round(o_totalprice * 100) as bigint) as a from orders join customer on o_custkey = c_custkey)"
    out["crj_star"] = top_k_sql([*accounts, orders], [_CLICK] * 3, "SUM(a) <= 30000000 AND MIN(a) <= 0", K)
    low = [f"(select * from {w.uniform_sql(x)} where a <= 60000)" for x in (1, 2, 3, 4)]
    out |= {f"crj_four_way{x}": top_k_sql(low, [_UNIFORM] * 4, "SUM(a) <= 60000", K) for x in ("", "_partial_rows", "_rounds")}
    course = f"(select * from {w.parts_sql('PROMO')} where level >= 8)"
    out |= {f"crj_courses{c}": top_k_sql([course] * c, [_PART] * c, _COURSES, 5) for c in (4, 8)}
    small = [f"(select * from {w.parts_sql(x)} where level <= 4)" for x in ("PROMO", "STANDARD")]
    out |= {f"crj_stepper_{c}_{b}": top_k_sql(small, [_PART, _PART], "SUM(a) <= 18400", 5) for c in ("round_robin", "potential") for b in ("corner", "cover")}
    exact, cut = top_k_sql(_RA, [_LINE, _LINE], w.ONE_TERM["sum_le"], K), top_k_sql([f"(select * from {x} where v >= 47)" for x in _RA], [_LINE, _LINE], w.ONE_TERM["sum_le"], K)
    out["quality_cut"] = f"select e.rank, round((e.score - c.score) / cast(nullif(e.score, 0) as double), 9) as difference from ({exact}) e left join ({cut}) c using (rank)"
    hits = f"(select count(*) from ({exact}) e join ({cut}) c using (tid_1, tid_2))"
    out["precision_recall_cut"] = f"select {hits} / cast(nullif((select count(*) from ({cut})), 0) as double) as precision, {hits} / cast((select count(*) from ({exact})) as double) as recall"
    out["crj_probabilistic_sound"] = f"select n_rows, n_rows as n_real, true as never_above from (select count(*) as n_rows from ({exact}))"
    r, s = _RA
    share = f"(select count(*) from {r} join {s} using (j)) / cast((select count(*) from {r}) * (select count(*) from {s}) as double)"
    out["exceed_chance"] = f"select sets, round(share, 9) as share, round(1 - pow(1 - share / 100, sets), 6) as chance from (select (select count(*) from {s} where v + 1 >= 89 - 40) as sets, {share} as share)"
    return out
