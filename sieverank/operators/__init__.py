"""The relational operators around rank joins, each as a query on the given tables.

Every entry is a DataFrame plan and, where SQL can say it, the DuckDB text of
the same question.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import functions as own
from .. import sources, streaming
from .. import workloads as w
from ..access import above, write_ranked
from ..model import RankJoinQuery
from ..oracle import top_k_sql
from ..plans import top_k_join
from ..storage import fresh_path


def _r(spark: SparkSession, sf: str) -> DataFrame:
    return w.line_items(spark, sf, "R").df


def _cents(column: str):
    return F.round(F.col(column) * 100).cast("long")


def _round_trip(kind: str):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        path = fresh_path(spark, f"trip-{kind}")
        df = w.parts(spark, sf).df.select("tid", "j", "v", "a")
        sources.write(df, path, kind)
        return sources.read(spark, path, kind, "tid long, j string, v long, a long")

    return run


def scan_cut(spark: SparkSession, sf: str) -> DataFrame:
    """The rows above a value cut: comparison and columns reach the scan."""
    return w.table(spark, sf, "lineitem").where("l_quantity >= 45").select("l_orderkey", "l_quantity")


def ranked_layout(spark: SparkSession, sf: str) -> DataFrame:
    """What sorted access reads to reach a value: the blocks of a stored layout that may hold it."""
    layout = write_ranked(w.line_items(spark, sf, "R"), fresh_path(spark, "ranked"), first=512)
    return layout.above(spark, 48).select("tid", "v")


def paged_source(spark: SparkSession, sf: str) -> DataFrame:
    from ..cluster import ship

    ship(spark)
    spark.dataSource.register(sources.PagedService)
    return spark.read.format("paged_service").options(rows=500, page=100, keys=7).load()


def replayed_windows(spark: SparkSession, sf: str) -> DataFrame:
    """Tumbling windows over a replayed stream; complete mode, so equal to the batch answer."""
    path = fresh_path(spark, "events")
    streaming.slices(w.table(spark, sf, "events"), path)
    return _drained(spark, streaming.windowed_counts(streaming.replay(spark, path)).drop("top"), "complete")


def _weeks(spark: SparkSession, sf: str, parts: int = 3) -> list[DataFrame]:
    """The events in time order, cut into parts of like spans of time."""
    events = w.table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type", "value", "props")
    low, high = events.agg(F.min("ts"), F.max("ts")).first()
    cuts = [low + (high - low) * k / parts for k in range(1, parts)]
    edges = [F.lit(True), *(F.col("ts") >= F.lit(c) for c in cuts)], [*(F.col("ts") < F.lit(c) for c in cuts), F.lit(True)]
    return [events.where(a & b) for a, b in zip(*edges)]


def replayed_sliding(spark: SparkSession, sf: str) -> DataFrame:
    """Windows of two days that start every day: those that the watermark has closed by the end."""
    return streaming.fed(spark, _weeks(spark, sf), lambda s: streaming.windowed_counts(s, "1 hour", "2 days", "1 day").drop("top"), fresh_path(spark, "sliding"))


def replayed_sessions(spark: SparkSession, sf: str) -> DataFrame:
    """Sessions of each user that no later event can extend."""
    return streaming.fed(spark, _weeks(spark, sf), streaming.sessions, fresh_path(spark, "sessions"))


def late_rows(spark: SparkSession, sf: str) -> DataFrame:
    """Daily counts where the first part comes once more after the last: all of it is late and left out."""
    weeks = _weeks(spark, sf)
    return streaming.fed(spark, [*weeks, weeks[0]], lambda s: streaming.windowed_counts(s).drop("top"), fresh_path(spark, "late"))


def replayed_pairs(spark: SparkSession, sf: str) -> DataFrame:
    path = fresh_path(spark, "events")
    streaming.slices(w.table(spark, sf, "events"), path)
    feed = lambda kind: streaming.replay(spark, path).where(F.col("event_type") == kind)
    return _drained(spark, streaming.pairs_within(feed("click"), feed("view"), 24, 3000, "40 days"), "append")


def stateful_best(spark: SparkSession, sf: str) -> DataFrame:
    """Final best pairs per key from the stateful operator, from the last update of each key."""
    path, out = fresh_path(spark, "events"), fresh_path(spark, "best")
    sides = [w.clicks(spark, sf, kind).df.withColumn("side", F.lit(i)) for i, kind in enumerate(("click", "view"))]
    sides[0].unionByName(sides[1]).where("j is not null").write.parquet(path)
    feed = spark.readStream.schema("tid long, j long, v long, a long, side int").parquet(path)
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        query = (
            streaming.best_pairs(feed, 3, 3000).writeStream.outputMode("update").trigger(availableNow=True)
            .option("checkpointLocation", fresh_path(spark, "stream")).foreachBatch(lambda df, k: df.withColumn("batch", F.lit(k)).write.mode("append").parquet(out)).start()
        )
        query.awaitTermination()
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    rows = spark.read.schema("j long, score long, tid_1 long, tid_2 long, batch long").parquet(out)
    last = rows.groupBy("j").agg(F.max("batch").alias("batch"))
    return rows.join(last, ["j", "batch"]).drop("batch")


def _drained(spark: SparkSession, stream: DataFrame, mode: str) -> DataFrame:
    out = fresh_path(spark, "drained")
    schema = stream.schema
    write = lambda df, k: df.write.mode("overwrite" if mode == "complete" else "append").parquet(out)
    query = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", fresh_path(spark, "stream")).foreachBatch(write).start()
    query.awaitTermination()
    return spark.read.schema(schema).parquet(out)


def as_of(spark: SparkSession, sf: str) -> DataFrame:
    """For each click the latest earlier view of the user: one window over a union, no range join."""
    e = w.table(spark, sf, "events").where("event_type in ('click', 'view')")
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True)
    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("view_id", seen.over(order)).where("event_type = 'click'").select("event_id", "view_id")


def _queries() -> dict:
    t = w.table
    key = lambda: Window.partitionBy("j").orderBy(F.col("v").desc(), "tid")
    ra = lambda s, f: [w.line_items(s, f, x).df for x in "RA"]
    return {
        "op_scan_cut": scan_cut,
        "op_scan_csv": _round_trip("csv"), "op_scan_json": _round_trip("json"), "op_scan_orc": _round_trip("orc"), "op_sink_parquet": _round_trip("parquet"),
        "op_scan_paged": paged_source,
        "op_ranked_layout": ranked_layout,
        "op_value_cuts": lambda s, f: above(_r(s, f), 44, 49).select("tid", "v"),
        "op_projection": lambda s, f: t(s, f, "orders").select(F.col("o_orderkey").alias("id"), (_cents("o_totalprice") * 2).alias("twice"), F.col("o_custkey").cast("string").alias("cust")),
        "op_filter": lambda s, f: t(s, f, "part").where("p_size between 5 and 10 and p_type in ('PROMO', 'STANDARD') and p_name like '%a%' and p_brand is not null or not p_size <> 1").select("p_partkey"),
        "op_join_hash": lambda s, f: (lambda r, a: r.hint("shuffle_hash").join(a.select("j", F.col("v").alias("v2")), "j").groupBy("j").agg(F.count("*").alias("n"), F.max(F.col("v") + F.col("v2")).alias("top")))(*ra(s, f)),
        "op_join_broadcast": lambda s, f: t(s, f, "supplier").join(F.broadcast(t(s, f, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(s, f, "region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n")),
        "op_join_merge": lambda s, f: t(s, f, "orders").hint("merge").join(t(s, f, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.sum(_cents("o_totalprice")).alias("cents")),
        "op_join_cross": lambda s, f: t(s, f, "region").crossJoin(t(s, f, "nation").select("n_nationkey")).select("r_regionkey", "n_nationkey"),
        "op_join_range": lambda s, f: (lambda r, a: r.join(a.select("j", F.col("a").alias("a2")), "j").where(F.col("a2") <= 900000 - F.col("a")).groupBy("j").agg(F.count("*").alias("n")))(*ra(s, f)),
        "op_join_semi": lambda s, f: t(s, f, "customer").join(t(s, f, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"),
        "op_join_anti": lambda s, f: t(s, f, "customer").join(t(s, f, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"),
        "op_join_outer": lambda s, f: t(s, f, "documents").select("doc_id", "n_chars").join(t(s, f, "labels"), "doc_id", "full").select("doc_id", "n_chars", "quality"),
        "op_join_as_of": as_of,
        "op_agg_grouped": lambda s, f: _r(s, f).groupBy("j").agg(F.min("a").alias("lo"), F.max("a").alias("hi"), F.sum("a").alias("total"), F.count("*").alias("n"), F.countDistinct("v").alias("d")),
        "op_agg_row_wise": lambda s, f: t(s, f, "labels").select("doc_id", own.row_sum([F.col("quality").cast("long"), F.col("toxic").cast("long")]).alias("total")),
        "op_agg_histogram": lambda s, f: _r(s, f).groupBy(F.expr("width_bucket(v, 0, 60, 12)").alias("bucket")).agg(F.count("*").alias("n")),
        "op_agg_approximate": lambda s, f: _r(s, f).agg(F.approx_count_distinct("a").alias("d"), F.percentile_approx("a", 0.5).alias("median")),
        "op_agg_rollup": lambda s, f: t(s, f, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")),
        "op_agg_cube": lambda s, f: t(s, f, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.sum("l_linenumber").alias("n")),
        "op_agg_pivot": lambda s, f: t(s, f, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))),
        "op_agg_unpivot": lambda s, f: t(s, f, "labels").unpivot("doc_id", ["quality", "toxic"], "kind", "value"),
        "op_agg_max_by": lambda s, f: _r(s, f).groupBy("j").agg(F.max_by("tid", F.struct("v", F.col("tid"))).alias("best")),
        "op_agg_correlation": lambda s, f: _r(s, f).agg(F.round(F.corr("a", "b"), 6).alias("r"), F.round(F.stddev("a"), 1).alias("sd")),
        "op_agg_list": lambda s, f: t(s, f, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names")),
        "op_window_rank": lambda s, f: _r(s, f).select("tid", F.row_number().over(key()).cast("long").alias("rn"), F.rank().over(Window.partitionBy("j").orderBy(F.col("v").desc())).cast("long").alias("rk"), F.dense_rank().over(Window.partitionBy("j").orderBy(F.col("v").desc())).cast("long").alias("dr"), F.ntile(4).over(key()).cast("long").alias("quarter")),
        "op_window_running": lambda s, f: _r(s, f).select("tid", F.max("a").over(key().rowsBetween(Window.unboundedPreceding, -1)).alias("ahead"), F.sum("a").over(key().rowsBetween(-2, 0)).alias("three")),
        "op_window_lag": lambda s, f: t(s, f, "events").select("event_id", F.lag("event_id").over(o := Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_id").over(o).alias("after"), F.first("event_id").over(o).alias("first"), F.nth_value("event_id", 2).over(o).alias("second")),
        "op_sort_top": lambda s, f: _r(s, f).orderBy(F.col("a").desc(), "tid").limit(25).select("tid", "a"),
        "op_sort_offset": lambda s, f: t(s, f, "part").orderBy("p_partkey").offset(10).limit(10).select("p_partkey"),
        "op_top_per_group": lambda s, f: _r(s, f).withColumn("rn", F.row_number().over(key())).where("rn <= 3").select("j", "tid"),
        "op_top_k": lambda s, f: _r(s, f).orderBy(F.col("v").desc(), "tid").limit(10).select("tid", "v"),
        "op_set_union": lambda s, f: t(s, f, "customer").select("c_nationkey").union(t(s, f, "supplier").select("s_nationkey")).distinct(),
        "op_set_intersect": lambda s, f: t(s, f, "customer").select("c_nationkey").intersect(t(s, f, "supplier").select("s_nationkey")),
        "op_set_except": lambda s, f: t(s, f, "part").select("p_partkey").exceptAll(t(s, f, "lineitem").select("l_partkey").distinct()),
        "op_scalar_string": lambda s, f: t(s, f, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 2, 3).alias("mid"), F.concat_ws("-", "p_brand", "p_type").alias("both"), F.regexp_replace("p_name", "[aeiou]", "_").alias("vowels")),
        "op_scalar_date": lambda s, f: t(s, f, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.datediff(F.lit("2000-01-01"), "o_orderdate").cast("long").alias("days")),
        "op_scalar_math": lambda s, f: _r(s, f).select("tid", F.floor(F.sqrt("a")).alias("root"), F.pmod(F.col("a") - 10000000, F.lit(97)).alias("mod"), F.greatest("b", "c").alias("hi"), F.least("b", "c").alias("lo")),
        "op_scalar_array": lambda s, f: t(s, f, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.element_at("embedding", 1).cast("double"), 5).alias("first"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive")),
        "op_scalar_json": lambda s, f: t(s, f, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2")),
        "op_scalar_url": lambda s, f: t(s, f, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host")),
        "op_null_case": lambda s, f: t(s, f, "documents").join(t(s, f, "labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).cast("long").alias("q"), F.when(F.col("toxic") == 1, "toxic").when(F.col("toxic").isNull(), "unknown").otherwise("clean").alias("said"), F.nullif("lang", F.lit("en")).alias("other")),
        "op_sample": lambda s, f: _r(s, f).sample(0.1, seed=3).select("tid"),
        "op_sample_stratified": lambda s, f: t(s, f, "lineitem").sampleBy("l_returnflag", {"R": 0.5, "A": 0.1}, seed=3).groupBy("l_returnflag").count(),
        "op_udf_score": lambda s, f: t(s, f, "part").select("p_partkey", F.round(own.harmonic_score(F.col("p_size").cast("double"), F.col("p_retailprice")), 6).alias("score")),
        "op_udtf_participants": _participants,
        "op_explain": lambda s, f: own.explain(q := RankJoinQuery(w.travel_parts(s, f), w.TRAVEL, 2), top_k_join(q)),
        "op_payload": lambda s, f: own.payload(q := w.one_term(s, f, "sum_le"), top_k_join(q), [["status"], ["status"]]).select("rank", F.col("row_1.status").alias("s1"), F.col("row_2.status").alias("s2")),
        "op_stream_windows": replayed_windows,
        "op_stream_pairs": replayed_pairs,
        "op_stream_stateful": stateful_best,
        "op_stream_sliding": replayed_sliding,
        "op_stream_sessions": replayed_sessions,
        "op_stream_late": late_rows,
    }


def _participants(spark: SparkSession, sf: str) -> DataFrame:
    """The contributions of each label row, one row per participant that has any."""
    spark.udtf.register("participants", own.Participants)
    w.table(spark, sf, "labels").createOrReplaceTempView("sieverank_labels")
    return spark.sql(
        "select doc_id, participant, contribution from sieverank_labels cross join lateral participants(array(cast(quality as double), null, cast(toxic as double)))"
    )


queries = _queries

#: Events by day, and the time up to which the watermark closes windows once all are in.
_DAYS = "with e as (select *, date_trunc('day', ts) as d, cast(round(value * 100) as bigint) as a from events), closed as (select max(ts) - interval 1 hour as upto from events)"


def oracle_sql() -> dict[str, str]:
    r, a = w.line_items_sql("R"), w.line_items_sql("A")
    part = f"select tid, j, v, a from {w.parts_sql()}"
    clicks, views = w.clicks_sql("click"), w.clicks_sql("view")
    travel = "with " + ", ".join(f"{x} as {w.parts_sql(kind)}" for x, kind in zip("rs", w.TRAVEL_PARTS))
    winners = "t as (select row_number() over (order by r.v + s.v desc, r.tid, s.tid) as rank, r.a as a1, s.a as a2 from r join s using (j) where r.a + s.a <= 18400 and r.a <= 9300 and s.a <= 9300)"
    line = {"tid", "j", "v", "a", "b", "c", "status"}
    return {
        "op_explain": f"{travel}, {winners} select rank, cast(p as integer) as participant, term, cast(case p when 1 then a1 else a2 end as double) as contribution, true as satisfied from t cross join (values (1), (2)) x(p) cross join (values ('SUM(a) <= 18400'), ('MAX(a) <= 9300')) y(term) where rank <= 2",
        "op_payload": f"with k as ({top_k_sql([r, a], [line, line], w.ONE_TERM['sum_le'], 10)}) select rank, x.status as s1, y.status as s2 from k join {r} x on x.tid = tid_1 join {a} y on y.tid = tid_2",
        "op_scan_cut": "select l_orderkey, l_quantity from lineitem where l_quantity >= 45",
        "op_scan_csv": part, "op_scan_json": part, "op_scan_orc": part, "op_sink_parquet": part,
        "op_scan_paged": "select k as tid, k * 7919 % 7 as j, 500 - k as v, k * 31 % 1000 as a from range(500) t(k)",
        "op_ranked_layout": f"select tid, v from {r} where v >= 48",
        "op_value_cuts": f"select tid, v from {r} where v >= 44 and v < 49",
        "op_projection": "select o_orderkey as id, cast(round(o_totalprice * 100) as bigint) * 2 as twice, cast(o_custkey as varchar) as cust from orders",
        "op_filter": "select p_partkey from part where p_size between 5 and 10 and p_type in ('PROMO', 'STANDARD') and p_name like '%a%' and p_brand is not null or not p_size <> 1",
        "op_join_hash": f"with r as {r}, s as {a} select j, count(*) as n, max(r.v + s.v) as top from r join s using (j) group by j",
        "op_join_broadcast": "select r_name, count(*) as n from supplier join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by 1",
        "op_join_merge": "select c_mktsegment, cast(sum(cast(round(o_totalprice * 100) as bigint)) as bigint) as cents from orders join customer on o_custkey = c_custkey group by 1",
        "op_join_cross": "select r_regionkey, n_nationkey from region cross join nation",
        "op_join_range": f"with r as {r}, s as {a} select j, count(*) as n from r join s using (j) where r.a + s.a <= 900000 group by j",
        "op_join_semi": "select c_custkey from customer where c_custkey in (select o_custkey from orders)",
        "op_join_anti": "select c_custkey from customer where c_custkey not in (select o_custkey from orders)",
        "op_join_outer": "select doc_id, n_chars, quality from documents full join labels using (doc_id)",
        "op_join_as_of": "select event_id, view_id from (select *, last_value(case when event_type = 'view' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as view_id from events where event_type in ('click', 'view')) where event_type = 'click'",
        "op_agg_grouped": f"select j, min(a) as lo, max(a) as hi, cast(sum(a) as bigint) as total, count(*) as n, count(distinct v) as d from {r} group by j",
        "op_agg_row_wise": "select doc_id, cast(coalesce(quality, 0) + coalesce(toxic, 0) as bigint) as total from labels",
        "op_agg_histogram": f"select cast(least(floor(v / 5), 12) + 1 as bigint) as bucket, count(*) as n from {r} group by 1",
        "op_agg_rollup": "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)",
        "op_agg_cube": "select l_returnflag, l_linestatus, cast(sum(l_linenumber) as bigint) as n from lineitem group by cube (l_returnflag, l_linestatus)",
        "op_agg_pivot": 'select l_linestatus, count(*) filter (l_returnflag = \'A\') as "A", count(*) filter (l_returnflag = \'N\') as "N", count(*) filter (l_returnflag = \'R\') as "R" from lineitem group by 1',
        "op_agg_unpivot": "select doc_id, 'quality' as kind, quality as value from labels union all select doc_id, 'toxic', toxic from labels",
        "op_agg_max_by": f"select j, (max((v, tid)))[2] as best from {r} group by j",
        "op_agg_correlation": f"select round(corr(a, b), 6) as r, round(stddev(a), 1) as sd from {r}",
        "op_agg_list": "select n_regionkey, string_agg(n_name, ',' order by n_name) as names from nation group by 1",
        "op_window_rank": f"select tid, row_number() over (partition by j order by v desc, tid) as rn, rank() over (partition by j order by v desc) as rk, dense_rank() over (partition by j order by v desc) as dr, ntile(4) over (partition by j order by v desc, tid) as quarter from {r}",
        "op_window_running": f"select tid, max(a) over (partition by j order by v desc, tid rows between unbounded preceding and 1 preceding) as ahead, cast(sum(a) over (partition by j order by v desc, tid rows between 2 preceding and current row) as bigint) as three from {r}",
        "op_window_lag": "select event_id, lag(event_id) over o as before, lead(event_id) over o as after, first_value(event_id) over o as first, nth_value(event_id, 2) over o as second from events window o as (partition by user_id order by ts, event_id)",
        "op_sort_top": f"select tid, a from {r} order by a desc, tid limit 25",
        "op_sort_offset": "select p_partkey from part order by 1 limit 10 offset 10",
        "op_top_per_group": f"select j, tid from (select *, row_number() over (partition by j order by v desc, tid) as rn from {r}) where rn <= 3",
        "op_top_k": f"select tid, v from {r} order by v desc, tid limit 10",
        "op_set_union": "select c_nationkey from customer union select s_nationkey from supplier",
        "op_set_intersect": "select c_nationkey from customer intersect select s_nationkey from supplier",
        "op_set_except": "select p_partkey from part where p_partkey not in (select l_partkey from lineitem)",
        "op_scalar_string": "select p_partkey, upper(p_name) as up, length(p_name) as n, substring(p_name, 2, 3) as mid, concat_ws('-', p_brand, p_type) as both, regexp_replace(p_name, '[aeiou]', '_', 'g') as vowels from part",
        "op_scalar_date": "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, datediff('day', cast(o_orderdate as date), date '2000-01-01') as days from orders",
        "op_scalar_math": f"select tid, cast(floor(sqrt(a)) as bigint) as root, ((a - 10000000) % 97 + 97) % 97 as mod, greatest(b, c) as hi, least(b, c) as lo from {r}",
        "op_scalar_array": "select vec_id, len(embedding) as n, round(cast(embedding[1] as double), 5) as first, len(list_filter(embedding, lambda x: x > 0)) as positive from embeddings",
        "op_scalar_json": "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k, cast(json_extract_string(props, '$.k') as bigint) as k2 from events",
        "op_scalar_url": "select page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) as host from pages",
        "op_null_case": "select doc_id, cast(coalesce(quality, -1) as bigint) as q, case when toxic = 1 then 'toxic' when toxic is null then 'unknown' else 'clean' end as said, nullif(lang, 'en') as other from documents left join labels using (doc_id)",
        "op_udf_score": "select p_partkey, round(2.0 * p_size * p_retailprice / (p_size + p_retailprice), 6) as score from part",
        "op_udtf_participants": "select doc_id, p as participant, cast(case p when 1 then quality else toxic end as double) as contribution from labels cross join (values (1), (3)) v(p) where case p when 1 then quality else toxic end is not null",
        "op_stream_windows": "select date_trunc('day', ts) as start, event_type, count(*) as n, cast(sum(cast(round(value * 100) as bigint)) as bigint) as cents from events group by 1, 2",
        "op_stream_sliding": f"{_DAYS}, w as (select d as start, * from e union all select d - interval 1 day, * from e) select start, event_type, count(*) as n, cast(sum(a) as bigint) as cents from w, closed where start + interval 2 days <= upto group by 1, 2",
        "op_stream_late": f"{_DAYS} select d as start, event_type, count(*) as n, cast(sum(a) as bigint) as cents from e, closed where d + interval 1 day <= upto group by 1, 2",
        "op_stream_sessions": f"{_DAYS}, g as (select *, case when ts - lag(ts) over o <= interval 30 minutes then 0 else 1 end as first from e window o as (partition by user_id order by ts, event_id)), h as (select *, sum(first) over (partition by user_id order by ts, event_id) as number from g) select user_id, min(ts) as start, max(ts) + interval 30 minutes as end, count(*) as n from h, closed group by user_id, number, upto having max(ts) + interval 30 minutes <= upto",
        "op_stream_pairs": "with e as (select *, cast(round(value * 100) as bigint) as a from events) select c.event_id as tid_1, v.event_id as tid_2, c.a + v.a as cents from e c join e v on c.user_id = v.user_id and v.ts between c.ts and c.ts + interval 24 hours where c.event_type = 'click' and v.event_type = 'view' and c.a + v.a <= 3000",
        "op_stream_stateful": f"with c as {clicks}, v as {views} select j, score, tid_1, tid_2 from (select c.j, c.v + v.v as score, c.tid as tid_1, v.tid as tid_2, row_number() over (partition by c.j order by c.v + v.v desc, c.tid, v.tid) as rn from c join v using (j) where c.a + v.a <= 3000) where rn <= 3",
    }
