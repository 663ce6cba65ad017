"""Blocks get the largest values first, and others only where these may still reach the k-th score."""

import os
import random
from glob import glob
from itertools import product

import duckdb
import pytest

import __spark_entry__ as entry
from sieverank.model import RankedRelation, RankJoinQuery
from sieverank.plans import blocks, one_pass, top_k_join
from sieverank.score import Score
from tests.test_plans import ROW, TEXTS, full_join

SF, SF_OF_DOCUMENTS = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
BY_LARGEST_VALUES = ["crj_sum_le_brute", "crj_avg_le_brute", "crj_count_le_brute", "crj_max_eq_brute", "crj_max_ge_brute", "crj_max_ge_promising", "crj_max_le_brute", "crj_min_eq_brute", "crj_min_ge_brute", "crj_min_le_brute", "crj_min_le_promising", "crj_sum_eq_brute", "crj_sum_ge_brute", "crj_sum_ge_promising", "crj_sum_gt_brute", "crj_avg_nulls_brute"]
needs_data = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data here")


@pytest.fixture
def passes(monkeypatch):
    """Rows of each relation in each call of the blocks."""
    seen, formed = [], one_pass.best_of_blocks

    def spy(q, sides, skip, block=None, held=None):
        seen.append([s.count() for s in sides])
        return formed(q, sides, skip, block, held)

    monkeypatch.setattr(one_pass, "best_of_blocks", spy)
    return seen


def rows_of(q, plan, **opts):
    return [tuple(r)[1:] for r in top_k_join(q, plan, **opts).df.orderBy("rank").collect()]


def relation(spark, rnd, size, least=0, most=9, start=0):
    rows = [(start + t, rnd.randint(0, 2), rnd.choice([None, *range(least, most)]), rnd.randint(0, 6), rnd.randint(0, 4)) for t in range(size)]
    return RankedRelation(spark.createDataFrame(rows, ROW))


@pytest.mark.parametrize("plan, opts", [("brute", {}), ("pushdown", {"prune": "promising", "use_remainder": True, "reduce_keys": True})])
def test_any_share_is_exact(spark, monkeypatch, plan, opts):
    monkeypatch.setattr(blocks, "BLOCK", 6)
    rnd = random.Random(31)
    scores = [Score(), Score("sum", (2, 0.5)), Score("min"), Score("max"), Score("sum", (1, 0)), Score("product"), Score(), Score("sum", (3, 2))]
    for text, score, share, k in zip(TEXTS, scores, (0.05, 0.2, 0.5) * 3, (3, 1, 6) * 3):
        monkeypatch.setattr(one_pass, "FIRST_SHARE", share)
        least = 0 if score.kind == "product" else -9
        q = RankJoinQuery([relation(spark, rnd, 40, least), relation(spark, rnd, 30, least, start=100)], text, k, score)
        present = q.with_(relations=[RankedRelation(r.df.where("v is not null")) for r in q.relations])
        assert rows_of(q, plan, **opts) == full_join(present)[:k], (text, score, share)


def test_relations_within_a_block_take_part_whole(spark, monkeypatch, passes):
    monkeypatch.setattr(blocks, "BLOCK", 20)
    small = spark.createDataFrame([(t, 0, t, 0, 0) for t in range(20)], ROW)
    large = spark.range(100).selectExpr("id as tid", "0 as j", "id as v", "id % 3 as a", "0 as b")
    q = RankJoinQuery([RankedRelation(small), RankedRelation(large)], "SUM(a) <= 0", 1)
    assert rows_of(q, "brute") == [(118, 19, 99)]
    assert passes == [[20, 2]]


def test_rows_below_the_first_share_are_found(spark, monkeypatch, passes):
    """The largest values have no partner, or too few: a score they reach bounds what is joined next, else all is."""
    monkeypatch.setattr(blocks, "BLOCK", 6)
    monkeypatch.setattr(one_pass, "FIRST_SHARE", 0.1)
    own = [spark.createDataFrame([(100 * i + t, t % 2 if t < 16 else 5 + i, t, 0, 0) for t in range(20)], ROW) for i in range(2)]
    q = RankJoinQuery([RankedRelation(df) for df in own], "", 3)
    assert rows_of(q, "brute") == full_join(q)[:3]
    assert passes == [[2, 2], [20, 20]]
    passes.clear()
    # the pair of 19 reaches 38 alone; ties with the k-th score by a smaller value and a smaller id count
    own = [spark.createDataFrame([(100 * i + (t if t else 50), 0 if t in (0, 19) else 1, 19 if t == 0 else t, 0, 0) for t in range(20)], ROW) for i in range(2)]
    for k in (1, 3, 5, 9):
        q = RankJoinQuery([RankedRelation(df) for df in own], "", k)
        assert rows_of(q, "brute") == full_join(q)[:k], k
    assert passes[0] == [2, 2]


def test_stored_rows_go_with_the_plan_that_read_them(spark, monkeypatch):
    monkeypatch.setattr(blocks, "BLOCK", 6)
    paths, kept = [], one_pass.written
    monkeypatch.setattr(one_pass, "written", lambda df, label: paths.append((label, (out := kept(df, label))[1])) or out)
    rnd = random.Random(32)
    q = RankJoinQuery([relation(spark, rnd, 40), relation(spark, rnd, 40, start=100)], "", 2)
    df = top_k_join(q, "brute").df
    left = [label for label, path in paths if glob(path.removeprefix("file://"))]
    assert {label for label, _ in paths} == {"largest", "best"} and "largest" not in left
    assert df.count() == 2


def test_values_are_counted_by_their_first_digits(spark):
    for values in ([*range(1, 1000)], [10**12 + 7 * x for x in range(1000)], [-(3**x) for x in range(30)], [0, 0, 0], [2**40, 5, -5]):
        r = RankedRelation(spark.createDataFrame([(i, 0, v, 0, 0) for i, v in enumerate(values)], ROW))
        n, most, cut = one_pass._largest(RankJoinQuery([r], "", 1))[0]
        assert (n, most) == (len(values), max(values)) and cut <= most
        assert sum(v >= cut for v in values) >= one_pass.FIRST_SHARE * n
    assert one_pass._largest(RankJoinQuery([RankedRelation(spark.createDataFrame([], ROW))], "", 1)) == [(0, None, None)]


@needs_data
@pytest.mark.parametrize("name", BY_LARGEST_VALUES)
def test_few_rows_are_dealt_and_answers_are_of_sql(spark, monkeypatch, passes, name):
    monkeypatch.setattr(blocks, "BLOCK", 40)
    monkeypatch.setattr(one_pass, "FIRST_SHARE", 0.2)
    sf = SF_OF_DOCUMENTS if "nulls" in name else SF
    got = [tuple(r) for r in entry.queries()[name](spark, sf).orderBy("rank").collect()]
    con = duckdb.connect()
    for t in ("lineitem", "documents", "labels"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    assert got == con.execute(f"select rank, score, tid_1, tid_2 from ({entry.oracle_sql()[name]}) order by rank").fetchall()
    whole = con.execute("select count(*) from documents" if "nulls" in name else "select count(*) from lineitem where l_returnflag in ('R', 'A')").fetchone()[0]
    assert passes and all(sum(n) < whole / 2 for n in passes)
