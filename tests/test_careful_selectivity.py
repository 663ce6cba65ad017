import pytest

from sieverank import selectivity as s
from sieverank.model import RankedRelation, RankJoinQuery
from sieverank.plans import top_k_join


def test_upper_end_of_a_sampled_share():
    assert s.upper_share(0, 20_000) == pytest.approx(3 / 20_000, rel=0.02)
    assert s.upper_share(10, 1000) == pytest.approx(0.01696, rel=0.01)
    assert s.upper_share(5, 5) == 1.0 and s.upper_share(0, 0) == 1.0


def test_a_sample_without_hits_is_no_chance_of_nil(spark):
    side = spark.range(2000).selectExpr("id as tid", "id % 2 as j", "id as v", "if(id < 2, 1000, 0) as a")
    q = RankJoinQuery([RankedRelation(side), RankedRelation(side)], "SUM(a) >= 2000", k=1)
    assert s.sampled_selectivity(q) == 0
    assert s.careful_selectivity(q) > 1e-6
    assert top_k_join(q, "probabilistic").stats["selectivity"] > 1e-6
