"""Levels of tool calls: long chains, cycles, and random dependencies against a plain search."""

import random

CALL, NEED = "conv_id long, call_id string", "conv_id long, call_id string, needed string"


def _got(spark, calls, needs):
    from sieverank.llm.tool_calls import levels

    rows = levels(spark.createDataFrame(calls, CALL), spark.createDataFrame(needs, NEED)).collect()
    assert len(rows) == len(calls)
    return {(r.conv_id, r.call_id): r.level for r in rows}


def test_a_chain_of_several_thousand_calls(spark):
    n = 5000
    calls = [(1, f"c{i}") for i in range(n)] + [(2, "c0"), (2, "c1")] + [(3, f"c{i}") for i in range(40)]
    needs = [(1, f"c{i}", f"c{i - 1}") for i in range(1, n)] + [(2, "c1", "c0")] + [(3, f"c{i}", f"c{i - 1 if i else 19}") for i in range(40)]
    got = _got(spark, calls, needs)
    assert all(got[1, f"c{i}"] == i for i in range(n))
    assert (got[2, "c0"], got[2, "c1"]) == (0, 1)
    assert all(got[3, f"c{i}"] is None for i in range(40))


def test_random_dependencies(spark):
    rnd = random.Random(2)
    calls, needs = [], []
    for conv in range(60):
        n = rnd.randint(1, 14)
        calls += [(conv, f"c{i}") for i in range(n)]
        back = 0.15 if conv % 3 == 0 else 0
        for i in range(n):
            for _ in range(rnd.choice([0, 1, 1, 1, 2, 3])):
                j = rnd.randrange(n) if rnd.random() < back else rnd.randrange(i + 1)
                if j != i or back:
                    needs.append((conv, f"c{i}", f"c{j}"))
    below = {c: {(conv, d) for conv, x, d in needs if (conv, x) == c} for c in calls}
    want, more = {}, True
    while more:
        ready = {c: max((want[d] + 1 for d in below[c]), default=0) for c in calls if c not in want and all(d in want for d in below[c])}
        want.update(ready)
        more = bool(ready)
    got = _got(spark, calls, needs)
    assert got == {c: want.get(c) for c in calls} and None in got.values() and max(want.values()) > 4
