"""Blocks of one task know the best scores of each other; rows reach them once, in few columns."""

import os
import random

import duckdb
import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__ as entry
from sieverank import model
from sieverank.model import RankedRelation, RankJoinQuery
from sieverank.parser import parse
from sieverank.plans import blocks
from sieverank.score import Score
from tests.test_plans import ROW, full_join

SF = "/root/testdata/sf0.001"
NARROW = ["crj_sum_lt_brute", "crj_sum_gt_brute", "crj_sum_eq_brute", "crj_sum_ge_brute", "crj_sum_ge_promising", "crj_sum_le_brute", "crj_min_le_brute", "crj_min_le_promising", "crj_avg_le_brute", "crj_avg_nulls_brute", "crj_count_le_brute", "crj_max_eq_brute", "crj_max_ge_brute", "crj_max_ge_promising", "crj_max_le_brute", "crj_min_eq_brute", "crj_min_ge_brute"]


def sides(rnd, terms, rows):
    return [blocks._Side(pa.table({"v": sorted((rnd.randint(0, 9) for _ in range(rows)), reverse=True), "t": list(range(rows)), "c0": [rnd.randint(0, 9) for _ in range(rows)]}), terms) for _ in range(2)]


@pytest.mark.parametrize("skip", [False, True])
@pytest.mark.parametrize("score", [Score(), Score("sum", (2, 0.5)), Score("min")])
def test_a_floor_drops_what_is_below_it_alone(skip, score):
    rnd = random.Random(21)
    terms = parse("SUM(a) <= 6").rewritten([{"a"}, {"a"}], frozenset(), frozenset())
    for k in (1, 5, 400):
        own = sides(rnd, terms, 30)
        whole = blocks.Block(own, terms, score, k, score.strict, skip).run().scores
        for floor in (3, 9, 14.5, 99):
            found = blocks.Block(own, terms, score, k, score.strict, skip, floor=floor).run().scores
            assert found[found >= floor].tolist() == whole[whole >= floor].tolist()


def test_a_block_out_of_reach_forms_no_row(monkeypatch):
    formed = []
    complete = blocks.Block._complete
    monkeypatch.setattr(blocks.Block, "_complete", lambda self, rows, starts, ends: formed.append(int((ends - starts).sum())) or complete(self, rows, starts, ends))
    terms = parse("SUM(a) <= -1").rewritten([{"a"}, {"a"}], frozenset("a"), frozenset())
    own = sides(random.Random(22), terms, 50)
    blocks.Block(own, terms, Score(), 3, True, False).run()
    assert sum(formed) == 50 * 50
    formed.clear()
    top = int(own[0].v[0] + own[1].v[0])
    blocks.Block(own, terms, Score(), 3, True, False, floor=top).run()
    assert sum(formed) == np.sum(own[0].v == own[0].v[0]) * np.sum(own[1].v == own[1].v[0])
    formed.clear()
    blocks.Block(own, terms, Score(), 3, True, False, floor=top + 1).run()
    assert not formed


def test_many_keys_of_a_task_and_columns_of_different_types(spark):
    """Ties everywhere; ids long and string, contributions long and double, so no column is common to both."""
    rnd = random.Random(23)
    rels = [RankedRelation(spark.createDataFrame([(t, rnd.randint(0, 15), rnd.randint(0, 4), rnd.randint(0, 4), 0) for t in range(200)], ROW)) for _ in range(2)]
    rels[1] = RankedRelation(rels[1].df.selectExpr("format_string('%04d', tid) as tid", "j", "cast(v as int) as v", "cast(a as double) as a"))
    for text, score in (("SUM(a) <= 1", Score()), ("SUM(a) = 7", Score("sum", (2, 0.5))), ("MIN(a) >= 3", Score("max")), ("MAX(a) <= 1", Score("product"))):
        q = RankJoinQuery(rels, text, 12, score)
        own = [q.narrow(i) for i in range(2)]
        want = full_join(q)[:12]
        for skip, block in ((False, 1000), (True, 1000), (False, 7), (True, 7)):
            assert [tuple(r)[1:] for r in model.best(q, blocks.best_of_blocks(q, own, skip, block)).orderBy("rank").collect()] == want, (text, skip, block)


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"create view {f.split('.')[0]} as select * from '{SF}/{f}'")
    return con


@pytest.mark.skipif(not os.path.isdir(SF), reason="no test data here")
@pytest.mark.parametrize("name", NARROW)
def test_no_empty_columns_and_answers_of_sql(spark, duck, monkeypatch, name):
    assert "null AS " not in entry.queries()[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(blocks, "BLOCK", 64)
    got = [tuple(r) for r in entry.queries()[name](spark, SF).orderBy("rank").collect()]
    assert got == duck.execute(f"select rank, score, tid_1, tid_2 from ({entry.oracle_sql()[name]}) order by rank").fetchall()
