"""The experiments' relations and constraints on the given tables.

Every relation has the shape (tid, j, v, a, b, ...) with exact integers, so
that sums and ties are the same in any engine.  Each builder has its DuckDB
counterpart beside it (``*_SQL``), used by the queries' oracles.  Bounds are
fixed literals, chosen for the stated share of joined rows at sf0.01.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .access import write_ranked
from .model import RankedRelation, RankJoinQuery
from .storage import fresh_path

#: The ten tuples of the worked example, values and costs times ten.
MUSEUMS = [(1, "a", 50, 135), (2, "a", 50, 150), (3, "b", 45, 100), (4, "a", 45, 150), (5, "b", 35, 50)]
RESTAURANTS = [(6, "c", 45, 500), (7, "b", 45, 200), (8, "b", 45, 100), (9, "a", 30, 50), (10, "a", 30, 100)]
_TUPLE = "tid long, j string, v long, a long"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def travel(spark: SparkSession) -> list[RankedRelation]:
    return [RankedRelation(spark.createDataFrame(rows, _TUPLE)) for rows in (MUSEUMS, RESTAURANTS)]


def line_items(spark: SparkSession, sf_dir: str, flag: str) -> RankedRelation:
    """Uniform data: v quantity (many ties), a price in cents, b discount, c tax in hundredths."""
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    df = table(spark, sf_dir, "lineitem").where(F.col("l_returnflag") == flag)
    return RankedRelation(df.select(
        ((F.col("l_orderkey") * 10 + F.col("l_linenumber")) * 100000000 + cents("l_extendedprice")).alias("tid"), (F.col("l_suppkey") % 100).alias("j"),
        F.col("l_quantity").cast("long").alias("v"), cents("l_extendedprice").alias("a"), cents("l_discount").alias("b"), cents("l_tax").alias("c"),
        F.col("l_linestatus").alias("status"), F.col("l_shipdate").alias("shipdate"),
    ))


def line_items_sql(flag: str) -> str:
    return (
        "(select (l_orderkey * 10 + l_linenumber) * 100000000 + cast(round(l_extendedprice * 100) as bigint) as tid, l_suppkey % 100 as j, cast(l_quantity as bigint) as v, "
        "cast(round(l_extendedprice * 100) as bigint) as a, cast(round(l_discount * 100) as bigint) as b, cast(round(l_tax * 100) as bigint) as c, l_linestatus as status "
        f"from lineitem where l_returnflag = '{flag}')"
    )


def clicks(spark: SparkSession, sf_dir: str, kind: str) -> RankedRelation:
    """Exponential data: v second of the day, a value in cents, 100 keys."""
    df = table(spark, sf_dir, "events").where(F.col("event_type") == kind)
    ts = F.col("ts")
    return RankedRelation(df.select(
        F.col("event_id").alias("tid"), F.get_json_object("props", "$.k").cast("long").alias("j"),
        (F.hour(ts) * 3600 + F.minute(ts) * 60 + F.floor(F.extract(F.lit("SECOND"), ts))).cast("long").alias("v"), F.round(F.col("value") * 100).cast("long").alias("a"),
    ))


def clicks_sql(kind: str) -> str:
    return (
        "(select event_id as tid, cast(json_extract_string(props, '$.k') as bigint) as j, cast(hour(ts) * 3600 + minute(ts) * 60 + second(ts) as bigint) as v, "
        f"cast(round(value * 100) as bigint) as a from events where event_type = '{kind}')"
    )


def parts(spark: SparkSession, sf_dir: str, kind: str | None = None) -> RankedRelation:
    """v size, a price in tenths, by brand; the travel example at scale."""
    df = table(spark, sf_dir, "part")
    if kind:
        df = df.where(F.col("p_type") == kind)
    return RankedRelation(df.select(
        F.col("p_partkey").alias("tid"), F.col("p_brand").alias("j"), F.col("p_size").cast("long").alias("v"), F.round(F.col("p_retailprice") * 10).cast("long").alias("a"),
        F.col("p_size").cast("long").alias("credits"), F.col("p_type").alias("category"), (F.col("p_size") % 10).cast("long").alias("level"),
    ))


def parts_sql(kind: str | None = None) -> str:
    where = f" where p_type = '{kind}'" if kind else ""
    return (
        "(select p_partkey as tid, p_brand as j, cast(p_size as bigint) as v, cast(round(p_retailprice * 10) as bigint) as a, cast(p_size as bigint) as credits, "
        f"p_type as category, cast(p_size % 10 as bigint) as level from part{where})"
    )


#: The travel example on parts: its two relations, and its constraint.
TRAVEL_PARTS, TRAVEL = ("PROMO", "STANDARD"), "SUM(a) <= 18400 AND MAX(a) <= 9300"


def travel_parts(spark: SparkSession, sf_dir: str) -> list[RankedRelation]:
    return [parts(spark, sf_dir, x) for x in TRAVEL_PARTS]


def accounts(spark: SparkSession, sf_dir: str, who: str) -> RankedRelation:
    """Customers or suppliers by nation; v and a are balances in cents, some negative."""
    p = who[0]
    cents = F.round(F.col(f"{p}_acctbal") * 100).cast("long")
    key = "c_custkey" if who == "customer" else "s_suppkey"
    return RankedRelation(table(spark, sf_dir, who).select(F.col(key).alias("tid"), F.col(f"{p}_nationkey").cast("long").alias("j"), cents.alias("v"), cents.alias("a")))


def accounts_sql(who: str) -> str:
    p, key = who[0], "c_custkey" if who == "customer" else "s_suppkey"
    return f"(select {key} as tid, cast({p}_nationkey as bigint) as j, cast(round({p}_acctbal * 100) as bigint) as v, cast(round({p}_acctbal * 100) as bigint) as a from {who})"


_PRIME, _ADD = 2147483647, (0, 9973, 13331, 77777)


def uniform(spark: SparkSession, sf_dir: str, seed: int) -> RankedRelation:
    """Three uniform columns in 0..999999 and 100 keys, by integer congruences of the event id."""
    h = (F.col("event_id") * 48271 + 1000003 * seed + 12345) % _PRIME
    df = table(spark, sf_dir, "events").select(F.col("event_id").alias("tid"), h.alias("h1"))
    for k, c in enumerate(_ADD, 1):
        df = df.withColumn(f"h{k + 1}", (F.col(f"h{k}") * F.col(f"h{k}") + c + seed) % _PRIME)
    return RankedRelation(df.select("tid", (F.col("h2") % 100).alias("j"), *((F.col(f"h{x}") % 1000000).alias(n) for x, n in ((3, "v"), (4, "a"), (5, "b")))))


def uniform_sql(seed: int) -> str:
    inner = f"(select event_id as tid, (event_id * 48271 + {1000003 * seed + 12345}) % {_PRIME} as h1 from events)"
    for k, c in enumerate(_ADD, 1):
        inner = f"(select *, (h{k} * h{k} + {c + seed}) % {_PRIME} as h{k + 1} from {inner})"
    return f"(select tid, h2 % 100 as j, h3 % 1000000 as v, h4 % 1000000 as a, h5 % 1000000 as b from {inner})"


#: Terms of the one-term experiments on line items: name to text.
ONE_TERM = {
    "sum_le": "SUM(a) <= 900000", "sum_ge": "SUM(a) >= 20000000", "sum_eq": "SUM(b) = 3", "min_le": "MIN(a) <= 200000", "min_ge": "MIN(a) >= 9500000",
    "min_eq": "MIN(b) = 1", "max_le": "MAX(a) <= 700000", "max_ge": "MAX(a) >= 10400000", "max_eq": "MAX(b) = 2",
    "count_le": "COUNT(a WHERE c >= 1) <= 0", "avg_le": "AVG(a) <= 500000", "sum_lt": "SUM(a) < 800000", "sum_gt": "SUM(a) > 20300000",
}


def one_term(spark: SparkSession, sf_dir: str, name: str, k: int = 10) -> RankJoinQuery:
    return RankJoinQuery([line_items(spark, sf_dir, f) for f in "RA"], ONE_TERM[name], k)


#: The experiments' constraints by workload, for uniform data, clicks (w08) and three relations (w10).
TEXTS = {
    "w02": "SUM(a) >= 1995528",
    "w03": "MIN(a) <= 5",
    "w04": "SUM(a) <= 4472",
    "w05": "SUM(a) >= 1920473 AND SUM(b) <= 79527",
    "w06": "SUM(a) >= 1920473 AND SUM(b) >= 1920473",
    "w08": "SUM(a) >= 69346",
    "w10": "SUM(a) <= 30000",
}


def _relations(spark: SparkSession, sf_dir: str, name: str) -> list[RankedRelation]:
    if name == "w08":
        return [clicks(spark, sf_dir, x) for x in ("click", "view")]
    return [uniform(spark, sf_dir, s) for s in ((1, 2, 3) if name == "w10" else (1, 2))]


def relations_sql(name: str) -> list[str]:
    if name == "w08":
        return [clicks_sql(x) for x in ("click", "view")]
    return [uniform_sql(s) for s in ((1, 2, 3) if name == "w10" else (1, 2))]


def workload(spark: SparkSession, sf_dir: str, name: str, k: int = 10) -> RankJoinQuery:
    """w02 to w06, w08 and w10 (three relations) of the plan, on plain relations."""
    return RankJoinQuery(_relations(spark, sf_dir, name), TEXTS[name], k)


_stored: dict[tuple, list[RankedRelation]] = {}


def stored(spark: SparkSession, sf_dir: str, name: str, k: int = 10, first: int = 2048, growth: float = 4.0) -> RankJoinQuery:
    """The same on ranked layouts, which sorted access presupposes; written once per session and data."""
    data = name if name in ("w08", "w10") else "uniform"
    key = (spark.sparkContext.applicationId, sf_dir, data, first, growth)
    if key not in _stored:
        folder = fresh_path(spark, f"ranked-{data}")
        _stored[key] = [write_ranked(r, f"{folder}/{i}", first, growth).relation(spark) for i, r in enumerate(_relations(spark, sf_dir, name))]
    return RankJoinQuery(_stored[key], TEXTS[name], k)
