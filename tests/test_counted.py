"""One job reads each relation once for its bins of values and for the figures of summed attributes."""

import os
import random

import duckdb
import pytest

import __spark_entry__ as entry
from sieverank.filters import inspected, unknown
from sieverank.model import RankedRelation, RankJoinQuery
from sieverank.plans import blocks, one_pass, top_k_join
from sieverank.score import Score
from tests.test_plans import ROW, full_join

SF, SF_OF_DOCUMENTS = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
COUNTED_ONCE = ["crj_avg_le_brute", "crj_avg_nulls_brute", "crj_sum_eq_brute", "crj_sum_ge_brute", "crj_sum_ge_promising", "crj_sum_gt_brute"]
needs_data = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data here")


@pytest.fixture
def looks(spark, monkeypatch):
    """Which relations were looked through for signs and nulls apart from the count of values."""
    frame = type(spark.range(1))  # the class of the session's frames, which has a first() of its own
    seen, first = [], frame.first
    monkeypatch.setattr(frame, "first", lambda self: seen.append(self.columns) or first(self))
    return seen


def relation(spark, rnd, size, start=0, a=(None, *range(-3, 7))):
    return RankedRelation(spark.createDataFrame([(start + t, rnd.randint(0, 2), rnd.choice([None, *range(9)]), rnd.choice(a), rnd.randint(0, 4)) for t in range(size)], ROW))


def test_figures_are_those_of_a_look_at_each_relation(spark):
    rnd = random.Random(41)
    plain, null, below, empty = (relation(spark, rnd, n, a=a) for n, a in ((40, (1, 2)), (40, (None, 1)), (40, (-1, 1)), (0, (1,))))
    alone = RankedRelation(spark.createDataFrame([(1, 0, None, -5, 0), (2, 0, None, None, 0), (3, 0, 4, 1, 0)], ROW))  # figures count tuples without value
    other = RankedRelation(plain.df.drop("a"))
    some = RankedRelation(plain.df.selectExpr("tid", "j", "v", "if(tid % 3 = 0, double('NaN'), double(a)) as a", "b"))
    numbers = RankedRelation(plain.df.selectExpr("tid", "j", "v", "if(v is null, double('NaN'), -1.5D) as a", "b"))
    for rels in ([plain, null], [below, plain], [empty, plain], [empty, empty], [alone, plain], [other, null], [plain, some], [numbers, below], [null, null]):
        q = RankJoinQuery(rels, "SUM(a) <= 3 AND AVG(b) <= 2 AND MIN(j) >= 0", 2)
        got, want = inspected(counted := one_pass.counted(q)), inspected(q)
        assert (got.signed, got.nullable) == (want.signed, want.nullable)
        assert not any(unknown(counted, i) for i in range(2))
        for r, c in zip(rels, counted.relations):
            assert sum(n for _, n, _ in c.spread) == r.df.where("v is not null").count()
    assert one_pass.counted(q.with_(relations=[RankedRelation(null.df, known={"a": (0, 7), "b": (0, 0)})] * 2)).relations[0].known["a"] == (0, 7)


@pytest.mark.parametrize("plan, opts", [("brute", {}), ("pushdown", {"prune": "promising"})])
def test_negatives_and_nulls_are_seen_by_the_count(spark, monkeypatch, looks, plan, opts):
    monkeypatch.setattr(blocks, "BLOCK", 6)
    rnd = random.Random(42)
    for text in ("SUM(a) <= -1", "SUM(a) >= 9", "AVG(a) <= 0", "AVG(a) >= 4 AND SUM(b) <= 3", "SUM(a) = -2", "AVG(b) <= 1"):
        q = RankJoinQuery([relation(spark, rnd, 40), relation(spark, rnd, 30, 100)], text, 4)
        looks.clear()
        got = [tuple(r)[1:] for r in top_k_join(q, plan, **opts).df.orderBy("rank").collect()]
        assert not looks
        present = inspected(q.with_(relations=[RankedRelation(r.df.where("v is not null")) for r in q.relations]))
        assert got == full_join(present)[:4], text


def test_a_product_of_negative_values_is_refused(spark):
    low = RankedRelation(spark.createDataFrame([(1, 0, -1, 0, 0)], ROW))
    with pytest.raises(ValueError):
        top_k_join(RankJoinQuery([low, low], "SUM(a) <= 3", 2, Score("product")), "brute")


@needs_data
@pytest.mark.parametrize("name", COUNTED_ONCE)
def test_no_look_besides_the_count_and_answers_of_sql(spark, looks, name):
    sf = SF_OF_DOCUMENTS if "nulls" in name else SF
    got = [tuple(r) for r in entry.queries()[name](spark, sf).orderBy("rank").collect()]
    con = duckdb.connect()
    for t in ("lineitem", "documents", "labels"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    assert got == con.execute(f"select rank, score, tid_1, tid_2 from ({entry.oracle_sql()[name]}) order by rank").fetchall()
    assert not looks
