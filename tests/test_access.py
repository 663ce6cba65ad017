"""Ranked layouts, hot keys, ties, floors, and plans that read by rounds."""

import random

import pytest
from pyspark.sql import functions as F
from test_plans import ROW, full_join, relations

from sieverank import metrics, selectivity
from sieverank.access import open_ranked, write_ranked
from sieverank.dominance import k_skyband, layers, survivors
from sieverank.filters import inspected, promising
from sieverank.model import RankedRelation, RankJoinQuery
from sieverank.outer import outer_top_k
from sieverank.plans import stepper, top_k_join
from sieverank.plans.rounds import Search
from sieverank.score import Score


def rows_of(result):
    return [tuple(r)[1:] for r in result.df.orderBy("rank").collect()]


@pytest.fixture(scope="module")
def stored(spark, tmp_path_factory):
    """Two relations of 3000 rows, plain and in ranked layouts."""
    folder = tmp_path_factory.mktemp("ranked")
    plain, ranked = [], []
    for i in range(2):
        df = spark.range(3000).selectExpr("id as tid", f"pmod(hash(id, {i}), 20) as j", f"pmod(hash(id, {i + 10}), 100000) as v", f"pmod(hash(id, {i + 20}), 1000) as a", f"pmod(hash(id, {i + 30}), 1000) as b")
        plain.append(RankedRelation(df))
        ranked.append(write_ranked(RankedRelation(df), str(folder / f"r{i}"), first=100).relation(spark))
    return plain, ranked


def test_layout_reads_only_the_blocks_it_needs(spark, stored):
    _, ranked = stored
    layout = open_ranked(spark, ranked[0].layout.path)
    assert layout.rows == 3000 and [n for _, n in layout.blocks][0] == pytest.approx(100, abs=20)
    assert layout.known["a"][1] == 0 and layout.bins["v"].total == 3000
    top = layout.above(spark, layout.blocks[0][0])
    assert top.count() == layout.blocks[0][1] and all("block=0" in f for f in top.inputFiles())
    q = RankJoinQuery(ranked, "SUM(a) >= 1500", 3)
    search = Search(q, "dominance", None, 4.0)
    read = set()
    while not search.done():
        read.update(f for x in search.layouts for f in x.block(spark, search.round).inputFiles())
        search.step()
    whole = set(ranked[0].df.inputFiles()) | set(ranked[1].df.inputFiles())
    assert read < whole and sum(search.result().stats["depths"]) * 3 < 6000
    plan = promising(q, 0, layout.block(spark, 0))._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<tid:bigint,j:int,v:int,a:int>" in plan


@pytest.mark.parametrize("text", ["SUM(a) <= 60 AND SUM(b) >= 900", "MIN(a) <= 3"])
def test_rounds_over_layouts_agree_with_the_full_join(stored, text):
    plain, ranked = stored
    want = rows_of(top_k_join(RankJoinQuery(plain, text, 5), "brute"))
    q = RankJoinQuery(ranked, text, 5)
    for plan, opts in (("post_filter", {}), ("rounds_sp", {"floor": True}), ("rounds_asp", {}), ("probabilistic", {"eps": 0.0}), ("auto", {})):
        assert rows_of(top_k_join(q, plan, **opts)) == want, plan


def test_stored_estimates_err_upwards(spark, stored):
    plain, ranked = stored
    for text in ("SUM(a) >= 1900", "SUM(a) <= 60", "MIN(a) <= 3", "MAX(b) >= 990", "MIN(a) >= 900"):
        q = RankJoinQuery(plain, text, 1)
        true = top_k_join(q.with_(k=10_000_000), "brute").df.count() / 3000**2
        estimate = selectivity.stored_selectivity(RankJoinQuery(ranked, text, 1))
        assert 0.9 * true <= estimate <= 2 * true + 1e-5, text


def test_negative_attributes_need_no_declaration(spark):
    rnd = random.Random(12)
    rels = [RankedRelation(spark.createDataFrame([(100 * i + t, rnd.randint(0, 2), rnd.randint(0, 9), rnd.randint(-9, 9), 0) for t in range(25)], ROW)) for i in range(2)]
    for text in ("SUM(a) <= -4", "SUM(a) >= 3", "AVG(a) <= -1"):
        q = RankJoinQuery(rels, text, 3)
        want = full_join(inspected(q))[:3]
        for plan in ("pushdown", "rounds_sp"):
            assert rows_of(top_k_join(q, plan)) == want, (text, plan)


def test_nulls(spark):
    left = RankedRelation(spark.createDataFrame([(1, 1, 9, None, 0), (2, 1, 5, 4, 0), (3, 1, None, 1, 0), (None, 1, 99, 1, 0), (4, None, 99, 1, 0)], ROW))
    right = RankedRelation(spark.createDataFrame([(7, 1, 3, 6, 0), (8, 1, 2, None, 0)], ROW))
    for plan in ("brute", "pushdown", "rounds_sp"):
        # (1, 7): 6 of one; (2, 7): 5; (2, 8): 4; (1, 8): of nothing
        assert rows_of(top_k_join(RankJoinQuery([left, right], "AVG(a) <= 5", 9), plan)) == [(8, 2, 7), (7, 2, 8)]
        assert rows_of(top_k_join(RankJoinQuery([left, right], "SUM(a) <= 4", 9), plan)) == [(11, 1, 8), (7, 2, 8)]
    alone = outer_top_k(RankJoinQuery([left, RankedRelation(right.df.where("tid = 7"))], "SUM(a) <= 6", 9), "left").df.collect()
    assert {(r.tid_1, r.tid_2) for r in alone} == {(1, 7), (4, None)}
    with pytest.raises(ValueError):
        left.validate()
    with pytest.raises(ValueError):
        top_k_join(RankJoinQuery([RankedRelation(left.df.withColumn("v", F.lit(-1)))] * 2, "", 1, Score("product")))


def test_several_keys_and_values(spark):
    rnd = random.Random(2)
    rows = [[(100 * i + t, rnd.choice([0, 1, None]), rnd.choice("xy"), rnd.randint(0, 5), rnd.randint(0, 5), rnd.randint(0, 5)) for t in range(20)] for i in range(2)]
    rels = [RankedRelation(spark.createDataFrame(r, "tid long, j int, l string, v long, u long, a long"), key=("j", "l"), value=("v", "u")) for r in rows]
    q = RankJoinQuery(rels, "SUM(a) <= 5", 4)
    pairs = [(x[3] + x[4] + y[3] + y[4], x[0], y[0]) for x in rows[0] for y in rows[1] if x[1] is not None and x[1:3] == y[1:3] and x[5] + y[5] <= 5]
    want = sorted(pairs, key=lambda r: (-r[0], *r[1:]))[:4]
    for plan in ("brute", "pushdown", "rounds_asp"):
        assert rows_of(top_k_join(q, plan)) == want


def test_probabilistic_counts_by_the_score_itself(spark):
    left = [(60, "j2"), (49, "j1"), *((v, "x") for v in range(1, 9))]
    right = [(40, "j3"), (39, "j1"), (38, "j2"), *((v, "y") for v in range(1, 9))]
    make = lambda rows: RankedRelation(spark.createDataFrame([(k, j, v) for k, (v, j) in enumerate(rows)], "tid long, j string, v long"))
    for score, best in ((Score("sum", (1, 5)), 250), (Score("min"), 39), (Score("max"), 60), (Score("product"), 60 * 38)):
        q = RankJoinQuery([make(left), make(right)], "", 1, score)
        assert rows_of(top_k_join(q, "brute"))[0][0] == best
        assert rows_of(top_k_join(q, "probabilistic", eps=0.0, first=1, growth=2.0))[0][0] == best


def test_partner_sets_never_count_too_few():
    rnd = random.Random(1)
    for score in (Score(), Score("sum", (1, 3, 2)), Score("min"), Score("max"), Score("product"), Score("user", on_values=lambda v: v[0] + max(v[1], v[2]))):
        for _ in range(20):
            values = [[rnd.uniform(0, 10) for _ in range(12)] for _ in range(3)]
            bins = []
            for own in values:
                counts, edges = selectivity.np.histogram(own, 8)
                bins.append(selectivity.Bins(edges[0], edges[1] - edges[0], counts.astype(float)))
            least = rnd.uniform(0, 25)
            true = sum(score.value([5.0, b, c]) >= least for b in values[1] for c in values[2])
            assert selectivity.partner_sets(0, [5.0, 9.0, 9.0], bins, least, score=score) >= true


def test_ties_are_all_returned_by_rounds(spark):
    df = spark.range(400).selectExpr("id as tid", "id % 2 as j", "7 - id div 100 as v", "id % 3 as a")
    q = RankJoinQuery([RankedRelation(df), RankedRelation(df.where("tid % 4 = 0"))], "SUM(a) <= 4", 3, ties="include")
    want = rows_of(top_k_join(q, "brute"))
    assert len(want) > 1000 and len({r[0] for r in want}) == 1
    assert sorted(rows_of(top_k_join(q, "rounds_sp", first=64))) == sorted(want)


def test_layers_hold_the_skyband():
    rnd = random.Random(7)
    for _ in range(100):
        points = selectivity.np.array([[rnd.randint(0, 9)] for _ in range(rnd.randint(1, 60))], dtype=float)
        limit = rnd.randint(1, 4)
        assert not (survivors(-selectivity.np.arange(len(points)), points, limit) & ~layers(points[:, 0], limit)).any()


@pytest.mark.parametrize("text", ["SUM(a) <= 500000", "SUM(a) >= 500000 AND SUM(b) <= 900"])
def test_a_hot_key_is_reduced_before_it_meets(spark, text):
    rows = 40_000
    df = spark.range(0, rows, 1, 8).selectExpr("id as tid", "if(id % 2 = 0, 0, id % 997) as j", "pmod(hash(id), 1000000) as v", "pmod(hash(id, 1), 1000000) as a", "pmod(hash(id, 2), 1000) as b")
    q = RankJoinQuery([RankedRelation(df)] * 2, text, 1)
    side = promising(q, 0)
    band = k_skyband(q, side, salts=16)
    plain = k_skyband(q, side, salts=1)
    assert {r.t for r in band.select("t").collect()} == {r.t for r in plain.select("t").collect()}
    # what the last step meets of the hot key: the skybands of its salted parts
    part = lambda s: k_skyband(q, side.where(F.pmod(F.xxhash64(F.lit(7), "t"), F.lit(16)) == s).where("k = 0"), salts=1).count()
    assert sum(part(s) for s in range(16)) < rows / 100


def test_many_relations_through_partial_rows(spark):
    rnd = random.Random(21)
    rels = relations(spark, rnd, 4, 9)
    for text in ("SUM(a) <= 9 AND MAX(b) >= 3", "SUM(a) >= 12", "MIN(a) >= 1 AND SUM(b WHERE a > 2) <= 6"):
        q = RankJoinQuery(rels, text, 4)
        want = full_join(q)[:4]
        assert rows_of(top_k_join(q, "multiway")) == want
    assert rows_of(top_k_join(q.with_(relations=rels[:3]), "rounds_sp", first=3)) == full_join(q.with_(relations=rels[:3]))[:4]
    with pytest.raises(ValueError):
        top_k_join(q.with_(score=Score("min")), "multiway")


def test_floor_in_one_pass(spark, stored):
    plain, _ = stored
    q = RankJoinQuery(plain, "SUM(a) >= 1500", 3)
    assert rows_of(top_k_join(q, "pushdown", floor=0.2)) == rows_of(top_k_join(q, "brute"))


def test_stop_steps_equal_the_stepper(spark):
    rnd = random.Random(9)
    for size, ties in ((5, "any"), (9, "stable"), (3, "stable")):
        left, right = relations(spark, rnd, 2, size)
        q = RankJoinQuery([left, RankedRelation(right.df.where("tid < 103"))], "SUM(a) <= 7", rnd.choice([1, 2, 5]), ties=ties)
        s = stepper.Stepper(q, "none")
        while not s.done():
            s.step()
        assert list(metrics.stop_steps(q).first())[1:] == s.depth
