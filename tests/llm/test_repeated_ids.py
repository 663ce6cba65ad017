"""op4 on rows that share a doc_id but not their text: the least text stands for all."""

import random


def test_the_least_text_is_sketched_and_verified(spark):
    from sieverank.llm.near_dedup import near_duplicates

    rnd = random.Random(6)
    text = lambda head, n: " ".join([head, *(f"w{rnd.randrange(10**6)}" for _ in range(n))])
    rows, want = [], {}
    for i in range(40):
        least, other = text("a", rnd.randint(20, 60)), text("b", rnd.randint(20, 60))
        rows += [(2 * i, least), (2 * i, other), (2 * i + 1, least if i % 2 else least + " more")]
        want[2 * i] = (len(least.split()) - 4, 2 * i)
        want[2 * i + 1] = (len(rows[-1][1].split()) - 4, 2 * i)
    rows += [(1000, None), (1000, "a"), (1001, "one two three four five six"), (1001, None)]
    want |= {1000: (1, 1000), 1001: (2, 1001)}
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == want
