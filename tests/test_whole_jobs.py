"""Whole jobs on larger or hotter inputs: what is joined, counted and read, against plain Python."""

import os
import random

import numpy as np
import pytest

import __spark_entry__ as entry
from sieverank import experiments, metrics, model, selectivity
from sieverank.model import RankedRelation, RankJoinQuery
from sieverank.plans import blocks, one_pass, stepper, top_k_join
from sieverank.score import Score
from tests.test_plans import ROW, TEXTS, full_join, relations

SF = "/root/testdata/sf0.001"
TRAVELS = ["crj_travel", "crj_travel_stepper", "op_explain"]
FORMED_IN_BLOCKS = ["crj_avg_le_brute", "crj_count_le_brute", "crj_max_eq_brute", "crj_max_ge_brute", "crj_max_ge_promising", "crj_max_le_brute", "crj_min_eq_brute", "crj_min_ge_brute", "crj_avg_nulls_brute", "crj_min_le_brute", "crj_sum_le_brute", "crj_min_le_promising", "crj_sum_eq_brute", "crj_sum_ge_brute", "crj_sum_ge_promising", "crj_sum_gt_brute", "crj_sum_lt_brute"]
needs_data = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data here")


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


@needs_data
def test_sound_joins_only_what_was_found(spark):
    df = entry.queries()["crj_probabilistic_sound"](spark, SF)
    assert plan_of(df).count("LeftSemi") >= 3
    row = df.first()
    assert row.n_rows == row.n_real and row.never_above


@pytest.mark.parametrize("choose", ["round_robin", "potential"])
def test_stepper_reads_pages(spark, monkeypatch, choose):
    monkeypatch.setattr(stepper, "PAGE", 5)
    rnd = random.Random(11)
    for text in TEXTS[:3]:
        q = RankJoinQuery(relations(spark, rnd, 2, 20), text, 3)
        found = [tuple(r)[1:] for r in stepper.run(q, choose=choose).df.orderBy("rank").collect()]
        monkeypatch.setattr(stepper, "PAGE", 1000)
        assert found == full_join(q)[:3]
        monkeypatch.setattr(stepper, "PAGE", 5)


def test_stepper_takes_any_number_of_rows(spark):
    df = spark.range(25_000).selectExpr("id as tid", "0 as j", "25000 - id as v", "id % 10 as a", "id as b")
    found = stepper.run(RankJoinQuery([RankedRelation(df)] * 2, "SUM(a) <= 4", 3))
    assert sorted(map(tuple, found.df.collect())) == [(1, 50000.0, 0, 0), (2, 49999.0, 0, 1), (3, 49999.0, 1, 0)]
    assert found.stats["sum_depths"] < 100


def test_pairs_are_counted_without_a_join(spark):
    rnd = random.Random(14)
    rels = [RankedRelation(spark.createDataFrame([(t, rnd.randint(0, 3), 1, rnd.choice([None, *range(7)]), 0) for t in range(60)], ROW)) for _ in range(2)]
    for text in [f"{f}(a) {c} {b}" for f, b in (("SUM", 6), ("MIN", 2), ("MAX", 4)) for c in ("<=", "<", ">=", ">", "=")]:
        q = RankJoinQuery(rels, text, 1)
        joined = model.join_all(q, [q.narrow(0), q.narrow(1)])
        assert selectivity.satisfied_pairs(q) == (model.feasible(q, joined).count(), joined.count()), text


@needs_data
def test_shares_are_measured_without_a_join(spark, monkeypatch):
    def never(*_, **__):
        raise AssertionError("joined")

    monkeypatch.setattr(model, "join_all", never)
    assert experiments.estimates(spark, SF, "uniform").count() == len(experiments.ESTIMATED["uniform"])


def test_stop_is_found_from_the_first_accesses(spark, monkeypatch):
    monkeypatch.setattr(metrics, "FIRST_STEPS", 4)
    rnd = random.Random(15)
    for text, k in zip(TEXTS[:4], (1, 3, 3, 400)):
        q = RankJoinQuery(relations(spark, rnd, 2, 20), text, k)
        s = stepper.Stepper(q, "none")
        while not s.done():
            s.step()
        assert tuple(metrics.stop_steps(q).first()) == (sum(s.depth), *s.depth)


@needs_data
@pytest.mark.parametrize("name", TRAVELS)
def test_travel_reads_its_table(spark, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        entry.queries()[name](spark, "/nowhere").collect()
    assert entry.queries()[name](spark, SF).count() > 0


def test_blocks_are_exact(spark):
    """Any block size, with and without the terms' help, two and three relations, scores of all kinds."""
    rnd = random.Random(12)
    for text, n, score, block in zip(TEXTS, [2, 3] * 4, [Score(), Score(), Score("sum", (2, 1)), Score("min"), Score("max"), Score("sum", (1, 0, 2)), Score("product"), Score()], [4, 1000, 1000, 6, 1000, 5, 1000, 1000]):
        q = RankJoinQuery(relations(spark, rnd, n, 18), text, 4, score)
        sides = [q.narrow(i) for i in range(n)]
        assert blocks.fits(q, sides)
        for skip in (False, True):
            rows = model.best(q, blocks.best_of_blocks(q, sides, skip, block)).orderBy("rank").collect()
            assert [tuple(r)[1:] for r in rows] == full_join(q)[:4], (text, n, skip)


def test_star_of_values_that_oppose_the_bound(spark):
    """No tuple dominates another where the value is what the bound holds down; the join is not formed whole."""
    rnd = random.Random(13)
    sizes = [300, 40, 3000]
    tables = [[(i * 10_000 + t, 0, v := rnd.randint(-1000 if i < 2 else 1, 10_000 if i < 2 else 400_000), v, 0) for t in range(n)] for i, n in enumerate(sizes)]
    q = RankJoinQuery([RankedRelation(spark.createDataFrame(t, ROW)) for t in tables], "SUM(a) <= 300000 AND MIN(a) <= 0", 5, signed=frozenset("a"))
    df = top_k_join(q, "pushdown").df
    assert "SortMergeJoin" not in plan_of(df) and "ShuffledHashJoin" not in plan_of(df)
    a, b, c = (np.array([r[2] for r in t]) for t in tables)
    total, least = a[:, None, None] + b[None, :, None] + c, np.minimum(np.minimum(a[:, None], b[None, :])[:, :, None], c)
    want = np.sort(total[(total <= 300_000) & (least <= 0)])[::-1][:5]
    assert [r.score for r in df.orderBy("rank").collect()] == want.tolist()


@needs_data
@pytest.mark.parametrize("name", FORMED_IN_BLOCKS)
def test_no_join_of_all_rows(spark, name):
    assert "Join" not in plan_of(entry.queries()[name](spark, SF))
