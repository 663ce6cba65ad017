"""Plans against a plain full join, the worked example, and edges."""

import itertools
import random

import pytest

from sieverank import metrics
from sieverank.model import RankedRelation, RankJoinQuery
from sieverank.plans import stepper, top_k_join
from sieverank.score import Score
from sieverank.workloads import travel

ROW = "tid long, j int, v long, a long, b long"


def full_join(q):
    tables = stepper._load(q)
    rows = []
    for combo in itertools.product(*tables):
        if len({x["k"] for x in combo}) == 1 and all(t.satisfied_by([x["c"][p] for x in combo]) for p, t in enumerate(q.terms)):
            rows.append((q.score.value([x["v"] for x in combo]), *(x["t"] for x in combo)))
    return sorted(rows, key=lambda r: (-r[0], *r[1:]))


def relations(spark, rnd, n, size=14):
    return [RankedRelation(spark.createDataFrame([(i * 100 + t, rnd.randint(0, 2), rnd.randint(0, 6), rnd.randint(0, 6), rnd.randint(0, 4)) for t in range(size)], ROW)) for i in range(n)]


TEXTS = ["SUM(a) <= 5", "SUM(a) >= 8", "MIN(a) <= 1 AND SUM(b) >= 3", "MAX(a) = 4", "SUM(a) = 6", "AVG(a WHERE b > 1) >= 3", "SUM(a WHERE b > 1) <= 4 AND MAX(b) >= 3", "AVG(a) < 2"]


@pytest.mark.parametrize("prune", ["none", "promising", "dominance", "adaptive"])
@pytest.mark.parametrize("bound", ["corner", "cover"])
def test_stepper_is_exact(spark, prune, bound):
    rnd = random.Random(3)
    base = [relations(spark, rnd, n) for n in (2, 3)]
    for text, rels in itertools.product(TEXTS, base):
        q = RankJoinQuery(rels, text, rnd.choice([1, 3]))
        s = stepper.Stepper(q, prune, bound=bound)
        while not s.done():
            s.step()
        assert s.results == full_join(q)[: q.k], (text, prune)
        assert all(x >= y for x, y in zip(s.bounds, s.bounds[1:])) or bound == "cover"


@pytest.mark.parametrize("plan", ["pushdown", "rounds_asp", "auto"])
def test_plans_are_exact(spark, plan):
    rnd = random.Random(5)
    for text in TEXTS[:3]:
        q = RankJoinQuery(relations(spark, rnd, 2, 30), text, 3)
        opts = {"first": 6} if plan.startswith("rounds") else {}
        assert [tuple(r)[1:] for r in top_k_join(q, plan, **opts).df.orderBy("rank").collect()] == full_join(q)[:3]


def test_worked_example(spark):
    q = RankJoinQuery(travel(spark), "SUM(a) <= 200", 2, ties="any")
    for prune in ("none", "dominance", "adaptive"):
        s = stepper.Stepper(q, prune)
        while not s.done():
            s.step()
        assert s.depth == [5, 4]
        assert s.bounds == [95] * 7 + [90, 80]
        assert s.results == [(90, 3, 8), (80, 1, 9)]
    assert [t for kind, t in s.pruned_ids if kind != "filter"] == [4, 2]
    assert tuple(metrics.stop_steps(q).first()) == (9, 5, 4)


def test_equal_tuples_do_not_erase_each_other(spark):
    same = RankedRelation(spark.createDataFrame([(t, 1, 5, 2, 0) for t in range(4)], ROW))
    other = RankedRelation(spark.createDataFrame([(9, 1, 5, 2, 0)], ROW))
    q = RankJoinQuery([same, other], "SUM(a) <= 9", 2)
    assert [r.tid_1 for r in top_k_join(q, "pushdown").df.orderBy("rank").collect()] == [0, 1]


def test_edges(spark):
    rnd = random.Random(8)
    rels = relations(spark, rnd, 2)
    empty = RankedRelation(rels[0].df.limit(0))
    nothing = RankJoinQuery([empty, rels[1]], "SUM(a) <= 5", 3)
    assert top_k_join(nothing, "pushdown").df.count() == top_k_join(nothing, "rounds_sp").df.count() == 0
    assert top_k_join(RankJoinQuery(rels, "SUM(a) <= 5", 0), "rounds_sp").df.count() == 0
    assert top_k_join(RankJoinQuery(rels, "SUM(a) <= 3 AND SUM(a) >= 4", 5)).df.count() == 0
    with pytest.raises(ValueError):
        RankedRelation(rels[0].df.union(rels[0].df)).validate()


def test_weak_scores_and_ties(spark):
    rnd = random.Random(4)
    rels = relations(spark, rnd, 2, 25)
    for score in (Score("min"), Score("sum", (0, 2))):
        q = RankJoinQuery(rels, "SUM(a) <= 6", 4, score)
        assert [tuple(r)[1:] for r in top_k_join(q, "pushdown").df.orderBy("rank").collect()] == full_join(q)[:4]
    q = RankJoinQuery(rels, "SUM(a) <= 6", 4, ties="include")
    rows = full_join(q)
    assert sorted(tuple(r)[1:] for r in top_k_join(q).df.collect()) == sorted(r for r in rows if r[0] >= rows[3][0])


def test_probabilistic_is_exact_at_no_risk_and_feasible_else(spark):
    rnd = random.Random(6)
    q = RankJoinQuery(relations(spark, rnd, 2, 40), "SUM(a) <= 4", 3)
    rows = full_join(q)
    assert [tuple(r)[1:] for r in top_k_join(q, "probabilistic", eps=0.0, first=8).df.orderBy("rank").collect()] == rows[:3]
    loose = top_k_join(q, "probabilistic", eps=0.9, first=8)
    assert all(tuple(r)[1:] in rows for r in loose.df.collect())


def test_pushed_filter_reaches_the_scan(spark, tmp_path):
    spark.range(100).selectExpr("id as tid", "id % 3 as j", "id as v", "id as a").write.parquet(str(tmp_path / "r"))
    r = RankedRelation(spark.read.parquet(str(tmp_path / "r")))
    from sieverank.filters import promising

    plan = promising(RankJoinQuery([r, r], "MAX(a) <= 7", 1), 0)._jdf.queryExecution().executedPlan().toString()
    assert "LessThanOrEqual(a,7)" in plan.split("PushedFilters")[1]
