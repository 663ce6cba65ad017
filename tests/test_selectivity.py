import random

import numpy as np
import pytest
from pyspark.sql.classic.dataframe import DataFrame

from sieverank import selectivity as s
from sieverank.access import Bins
from sieverank.constraints import Term
from sieverank.model import RankedRelation, RankJoinQuery


@pytest.mark.parametrize("aggregate, fold", [("SUM", np.sum), ("MIN", np.min), ("MAX", np.max)])
@pytest.mark.parametrize("compare", ["<=", ">="])
@pytest.mark.parametrize("n", [2, 3])
def test_closed_forms_against_draws(aggregate, fold, compare, n):
    rng = np.random.default_rng(1)
    for draw, share in ((rng.random((400_000, n)), lambda b: s.uniform(aggregate, compare, b, n)), (rng.exponential(0.5, (400_000, n)), lambda b: s.exponential(aggregate, compare, b, n, 2.0))):
        for bound in (0.3, 0.9, 1.7):
            x = fold(draw, axis=1)
            true = np.mean(x <= bound if compare == "<=" else x >= bound)
            assert share(bound) == pytest.approx(true, abs=4e-3)


def test_sum_at_least_is_mirrored_by_n_minus_bound():
    assert s.uniform("SUM", ">=", 1.7, 2) == pytest.approx(0.045)


def test_empirical_matches_uniform():
    h = Bins(0.0, 0.001, np.ones(1000))
    assert s.empirical(Term("SUM", "a", "<=", 0.6), [h, h]) == pytest.approx(0.18, abs=2e-3)
    assert s.empirical(Term("MIN", "a", "<=", 0.3), [h, h]) == pytest.approx(0.51, abs=2e-3)


def test_risk():
    assert s.exceed_prob(1e-5, 0) == 0 and s.exceed_prob(1, 3) == 1
    assert s.exceed_prob(1e-12, 10) == pytest.approx(1e-11)
    h = Bins(0.0, 1.0, np.ones(10))
    assert s.partner_sets(0, [5.0, 9.0], [h, h], 12.0) == 4  # bins whose upper edge is 7 or more


def test_pairs_of_many_terms_in_two_jobs(spark, monkeypatch):
    rnd = random.Random(31)
    rels = [RankedRelation(spark.createDataFrame([(t, rnd.randint(0, 3), 1, rnd.choice([None, *range(7)])) for t in range(60)], "tid long, j int, v long, a long")) for _ in range(2)]
    texts = [f"{f}(a) {c} {b}" for f, b in (("SUM", 6), ("MIN", 2), ("MAX", 4)) for c in ("<=", "<", ">=", ">", "=")]
    want = [s.satisfied_pairs(RankJoinQuery(rels, x, 1)) for x in texts]
    asked = []
    act = DataFrame.collect
    monkeypatch.setattr(DataFrame, "collect", lambda self: asked.append(self) or act(self))
    met, joined = s.pairs_by_term(RankJoinQuery(rels, " AND ".join(texts), 1))
    assert [(x, joined) for x in met] == want
    assert len(asked) == 2


def test_pairs_without_a_common_key(spark):
    rels = [RankedRelation(spark.createDataFrame([(1, j, 1, 1)], "tid long, j int, v long, a long")) for j in (1, 2)]
    assert s.pairs_by_term(RankJoinQuery(rels, "SUM(a) <= 2 AND MIN(a) <= 2", 1)) == ([0, 0], 0)
