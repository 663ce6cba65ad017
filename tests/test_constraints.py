"""Language, classification and the definitions behind it."""

import itertools
import random

import pytest

from sieverank.constraints import Property, Term
from sieverank.parser import ConstraintSyntaxError, parse


@pytest.mark.parametrize("text", ["SUM(cost) <= 20 AND MAX(cost) <= 15", "SUM(credits WHERE category = 'data''base' AND level >= 6) >= 75", "COUNT(*) < 3", "AVG(a) > 1.5", ""])
def test_text_round_trip(text):
    once = parse(text)
    assert parse(str(once)) == once


@pytest.mark.parametrize("text, position", [("SUM(cost) <= ", 13), ("SUM cost", 4), ("SUM(a) <= 1 OR MIN(a) >= 2", 12), ("SUM(a) ~ 3", 7)])
def test_errors_have_positions(text, position):
    with pytest.raises(ConstraintSyntaxError) as e:
        parse(text)
    assert e.value.position == position


def _sub(rows):
    return [s for n in range(1, len(rows) + 1) for s in itertools.combinations(rows, n)]


@pytest.mark.parametrize("aggregate", ["MIN", "MAX", "SUM"])
@pytest.mark.parametrize("compare", ["<=", ">=", "=", "<", ">"])
def test_properties_hold_on_random_sets(aggregate, compare):
    rnd = random.Random(f"{aggregate}{compare}")
    for _ in range(300):
        t = Term(aggregate, "a", compare, rnd.randint(0, 12))
        rows = [rnd.choice([rnd.randint(0, 9), None if aggregate != "SUM" else 0]) for _ in range(3)]
        whole = t.satisfied_by(rows)
        kind = t.property()
        if whole:  # what a satisfying row needs of its parts
            assert all(t.promising_value(r) for r in rows)
            assert all(t.partial_ok(list(s)) for s in _sub(rows))
        if kind is Property.MONOTONE and any(t.satisfied_by(list(s)) for s in _sub(rows)):
            assert whole
        if kind is Property.DIRECT:
            assert whole == all(t.promising_value(r) for r in rows)


def test_dominance_coordinates_agree_with_exchange():
    """A tuple that is as good in its coordinate can stand in for the other in any row."""
    for aggregate, compare, bound in itertools.product(["MIN", "MAX", "SUM"], ["<=", ">=", "=", "<", ">"], range(0, 7)):
        t = Term(aggregate, "a", compare, bound)
        for a, b in itertools.product(range(4), repeat=2):
            if not (t.promising_value(a) and t.promising_value(b)):
                continue
            ca, cb = t.coordinate_of(a), t.coordinate_of(b)
            if ca is None or (ca[1] >= cb[1] if ca[0] == "max" else ca[1] == cb[1]):
                for rest in itertools.product(range(4), repeat=2):
                    if t.satisfied_by([b, *rest]):
                        assert t.satisfied_by([a, *rest]), (t, a, b, rest)


def test_empty_multisets():
    assert Term("MIN", "a", ">=", 3).satisfied_by([None]) and not Term("MIN", "a", "<=", 3).satisfied_by([None])
    assert Term("MAX", "a", "<=", 3).satisfied_by([None]) and not Term("MAX", "a", ">=", 3).satisfied_by([None])
    assert Term("SUM", "a", "<=", 0).satisfied_by([0, 0])
