"""Selectivity estimates and the probability of missing a better row."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .access import Bins
from .constraints import COMPARE, Term
from .model import RankJoinQuery, feasible, join_all
from .score import Score


def join_selectivity(sides: list[DataFrame]) -> float:
    """Joined rows over the product of sizes, exactly, from counts per key."""
    counts = [s.groupBy("k").agg(F.count("*").alias(f"n{i}")) for i, s in enumerate(sides)]
    wide = counts[0]
    for c in counts[1:]:
        wide = wide.join(c, "k")
    product = F.lit(1.0)
    for i in range(len(sides)):
        product = product * F.col(f"n{i}")
    joined = wide.agg(F.sum(product)).first()[0] or 0.0
    sizes = [c.agg(F.sum(f"n{i}")).first()[0] or 0 for i, c in enumerate(counts)]
    return joined / math.prod(sizes) if all(sizes) else 0.0


def satisfied_pairs(q: RankJoinQuery) -> tuple[int, int]:
    """Satisfying and all joined rows of two relations on one key and one term, counted without forming them."""
    (met,), joined = pairs_by_term(q)
    return met, joined


def pairs_by_term(q: RankJoinQuery) -> tuple[list[int], int]:
    """Of two relations on one key, the joined rows that satisfy each term by itself, and all, without forming them.

    For MIN and MAX, rows per key and what they meet say all: one job for all
    such terms.  For SUM, each contribution asks how many of the other
    relation's are within the bound: one running count per term and key, over
    distinct contributions, and one job again.
    """
    terms, sides = q.terms, [q.narrow(i) for i in range(2)]
    sums = [p for p, t in enumerate(terms) if t.aggregate == "SUM"]
    met, joined = [0] * len(terms), 0
    long = lambda c: c.cast("decimal(38,0)")
    if len(sums) < len(terms):
        counts, products = [[F.count("*").alias(f"n{i}")] for i in range(2)], []
        for p, t in enumerate(terms):
            if p in sums:
                continue
            c, need = F.col(f"c{p}"), t.necessary()
            may = c.isNull() | COMPARE[need](c, F.lit(t.bound)) if need else F.lit(True)
            short = may & ~F.coalesce(COMPARE[t.compare](c, F.lit(t.bound)), F.lit(False)) if need != t.compare else F.lit(False)
            for i in range(2):
                counts[i] += [F.count_if(may).alias(f"may{i}_{p}"), F.count_if(short).alias(f"short{i}_{p}")]
            products += [F.sum(long(F.col(f"{x}0_{p}")) * F.col(f"{x}1_{p}")).alias(f"{x}_{p}") for x in ("may", "short")]
        wide = sides[0].groupBy("k").agg(*counts[0]).join(sides[1].groupBy("k").agg(*counts[1]), "k")
        row = wide.agg(F.sum(long(F.col("n0")) * F.col("n1")).alias("n"), *products).first()
        joined = int(row["n"] or 0)
        for p in range(len(terms)):
            if p not in sums:
                met[p] = int((row[f"may_{p}"] or 0) - (row[f"short_{p}"] or 0))
    placed = None
    for p in sums:
        left, right = (s.groupBy("k", F.col(f"c{p}").alias("x")).count() for s in sides)
        # the other's contributions up to the bound less one's own: with the bound itself, and without it
        asked = left.select("k", (F.lit(terms[p].bound) - F.col("x")).alias("x"), F.lit(0).cast("long").alias("n"), F.col("count").alias("times"))
        given = right.select("k", "x", F.col("count").alias("n"), F.lit(0).cast("long").alias("times"))
        window = Window.partitionBy("k").orderBy("x")
        upto = F.sum("n").over(window)
        same = asked.unionByName(given).groupBy("k", "x").agg(F.sum("n").alias("n"), F.sum("times").alias("times"))
        own = same.select(F.lit(p).alias("p"), "n", "times", upto.alias("upto"), F.sum("n").over(Window.partitionBy("k")).alias("all"))
        within = {"<=": F.col("upto"), "<": F.col("upto") - F.col("n"), "=": F.col("n"), ">=": F.col("all") - F.col("upto") + F.col("n"), ">": F.col("all") - F.col("upto")}[terms[p].compare]
        own = own.groupBy("p").agg(F.sum(long(F.col("times")) * within).alias("met"), F.sum(long(F.col("times")) * F.col("all")).alias("joined"))
        placed = own if placed is None else placed.unionByName(own)
    for row in placed.collect() if sums else ():
        met[row["p"]], joined = int(row["met"] or 0), int(row["joined"] or 0)
    return met, joined


def irwin_hall(x: float, n: int) -> float:
    """P(sum of n uniform values on [0, 1] <= x)."""
    if x <= 0:
        return 0.0
    if x >= n:
        return 1.0
    return sum((-1) ** j * math.comb(n, j) * (x - j) ** n for j in range(int(x) + 1)) / math.factorial(n)


def uniform(aggregate: str, compare: str, bound: float, n: int) -> float:
    """Share of rows of n independent uniform values on [0, 1] that satisfy a term."""
    if aggregate == "SUM":
        return irwin_hall(bound, n) if compare in ("<", "<=") else irwin_hall(n - bound, n)
    at = min(max(bound, 0.0), 1.0)
    if aggregate == "MIN":
        return 1 - (1 - at) ** n if compare in ("<", "<=") else (1 - at) ** n
    return at**n if compare in ("<", "<=") else 1 - at**n


def exponential(aggregate: str, compare: str, bound: float, n: int, rate: float) -> float:
    """The same for exponential values of this rate."""
    x = max(bound, 0.0) * rate
    if aggregate == "SUM":
        below = 1 - math.exp(-x) * sum(x**m / math.factorial(m) for m in range(n))
    elif aggregate == "MIN":
        below = 1 - math.exp(-n * x)
    else:
        below = (1 - math.exp(-x)) ** n
    return below if compare in ("<", "<=") else 1 - below


def value_histogram(side: DataFrame, column: str = "v", bins: int = 1024) -> Bins:
    """Equal-width counts of a column: one job for the range, one for the counts."""
    x = F.col(column).cast("double")
    low, high = side.agg(F.min(x), F.max(x)).first()
    if low is None:
        return Bins(0.0, 1.0, np.zeros(1))
    width = (high - low) / bins or 1.0
    counts = np.zeros(bins)
    for r in side.where(F.col(column).isNotNull()).groupBy(F.least(F.floor((x - low) / width), F.lit(bins - 1)).alias("b")).count().collect():
        counts[int(r["b"])] += r["count"]
    return Bins(float(low), float(width), counts)


def empirical(term: Term, bins: list[Bins], careful: bool = False) -> float:
    """From histograms of the attribute in each relation, taken as independent.

    ``careful``: whatever part of a bin might satisfy the term counts whole.
    """
    if any(not h.total for h in bins):
        return 0.0
    if term.aggregate == "SUM":
        width = max(h.width for h in bins)
        low, dist = 0.0, np.ones(1)
        for h in bins:
            to = np.zeros(int(math.ceil(len(h.counts) * h.width / width)) + 1)
            np.add.at(to, ((np.arange(len(h.counts)) + 0.5) * h.width / width).astype(int), h.counts / h.total)
            dist, low = np.convolve(dist, to), low + h.low
        centre = low + (np.arange(len(dist)) + 0.5 * len(bins)) * width
        slack = (len(bins) + 1) * width if careful else 0.0
        up, down = centre - slack <= term.bound, centre + slack >= term.bound
        met = up if term.compare in ("<", "<=") else down if term.compare in (">", ">=") else (up & down if careful else np.abs(centre - term.bound) <= width / 2)
        return min(1.0, float(dist[met].sum()))
    below = []
    for h in bins:
        place = (term.bound - h.low) / h.width - np.arange(len(h.counts))
        if careful:
            part = place >= 0 if term.compare in ("<", "<=") else place >= 1
        else:
            part = np.clip(place, 0, 1)
        below.append(float((h.counts * part).sum() / h.total))
    if term.compare == "=":
        return 1.0 if careful else 0.0
    if term.aggregate == "MIN":
        out = 1 - math.prod(1 - b for b in below)
        return out if term.compare in ("<", "<=") else 1 - out
    out = math.prod(below)
    return out if term.compare in ("<", "<=") else 1 - out


def _sampled(q: RankJoinQuery, rows: int, seed: int) -> tuple[int, int, bool]:
    """Satisfying and all rows of a join of samples, and whether the samples are the whole relations."""
    sides = [q.narrow(i) for i in range(q.n)]
    sizes = [s.count() for s in sides]
    if not all(sizes):
        return 0, 0, True
    joined = (join_selectivity(sides) if q.on == "key" else 1.0) * math.prod(sizes)
    share = min(1.0, (rows / joined) ** (1 / q.n)) if joined else 1.0
    parts = [s if share >= 1 else s.sample(share, seed=seed + i) for i, s in enumerate(sides)]
    both = join_all(q, parts)
    total = both.count()
    return feasible(q, both).count() if total else 0, total, share >= 1


def sampled_selectivity(q: RankJoinQuery, rows: int = 20_000, seed: int = 11) -> float:
    """Share of joined rows that satisfy the constraint, on samples of each relation.

    Bernoulli samples sized so that the sampled join has about ``rows`` rows.
    """
    hits, total, _ = _sampled(q, rows, seed)
    return hits / total if total else 0.0


def upper_share(hits: int, total: int) -> float:
    """A share that ``hits`` of ``total`` sampled rows exceed in one case of twenty only; about 3 / total without hits."""
    n = hits + 1
    return min(1.0, n * (1 - 1 / (9 * n) + 1.645 / (3 * math.sqrt(n))) ** 3 / total) if total else 1.0


def careful_selectivity(q: RankJoinQuery, rows: int = 20_000, seed: int = 11) -> float:
    """As ``sampled_selectivity``, but where a sample was taken the upper end of what it allows."""
    hits, total, whole = _sampled(q, rows, seed)
    if whole:
        return hits / total if total else 0.0
    return upper_share(hits, total)


def combined(shares: list[float], join: float = 1.0) -> float:
    """Of a conjunction and the join, taken as independent."""
    return join * math.prod(shares)


def normalise(aggregate: str, bound: float, low: float, high: float, carriers: int) -> float:
    """The bound after scaling an attribute from [low, high] to [0, 1]."""
    return (bound - (carriers * low if aggregate == "SUM" else low)) / (high - low)


def stored_selectivity(q: RankJoinQuery) -> float:
    """Share of all combinations that join and satisfy, from the relations' layouts alone.

    Terms and join are taken as independent; a term that the stored counts
    cannot say anything of (a predicate, an equality of extremes) counts as
    always met, so the figure errs upwards.
    """
    spark = q.relations[0].df.sparkSession
    layouts = [r.layout for r in q.relations]
    share = 1.0
    for t in q.terms:
        have = [x.bins[t.attribute] for x in layouts if t.attribute in x.bins]
        if t.where or t.shift or t.attribute is None or len(have) != sum(t.attribute in x.schema.names for x in layouts) or not have:
            continue
        share *= empirical(t, have, careful=True)
    if q.on != "key":
        return share
    names = layouts[0].key
    keys = [x.keys(spark).select(*(F.col(c).alias(n) for c, n in zip(x.key, names)), F.col("rows").alias(f"n{i}")) for i, x in enumerate(layouts)]
    wide = keys[0]
    for k in keys[1:]:
        wide = wide.join(k, list(names))
    product = F.lit(1.0)
    for i in range(q.n):
        product = product * F.col(f"n{i}")
    joined = wide.agg(F.sum(product)).first()[0] or 0.0
    return share * joined / max(1.0, math.prod(float(x.rows) for x in layouts))


#: Most cells of a grid over several relations' values.
_CELLS = 1 << 20


def _coarse(h: Bins, bins: int) -> Bins:
    """Neighbouring bins put together until there are at most ``bins``."""
    step = -(-len(h.counts) // bins)
    return Bins(h.low, h.width * step, np.add.reduceat(h.counts, np.arange(0, len(h.counts), step))) if step > 1 else h


def partner_sets(i: int, ceilings: list[float], bins: list[Bins], least: float, ties: bool = True, score: Score | None = None) -> float:
    """Sets of one tuple from each other relation whose values, with relation i's ceiling, exceed ``least``.

    ``bins``: values of each relation.  Bins count whole and by their upper
    edge, which a monotone score cannot pass, so the number errs upwards.
    """
    score = score or Score()
    n, others = len(bins), [j for j in range(len(bins)) if j != i]
    each = max(2, int(_CELLS ** (1 / len(others)))) if others else 1
    grid = {j: _coarse(bins[j], each) for j in others}
    tops = dict(zip(others, np.meshgrid(*(grid[j].low + (np.arange(len(grid[j].counts)) + 1) * grid[j].width for j in others), indexing="ij", sparse=True)))
    counts = 1.0
    for part in np.meshgrid(*(grid[j].counts for j in others), indexing="ij", sparse=True):
        counts = counts * part
    reach = score.array([tops[j] if j in tops else np.float64(ceilings[i]) for j in range(n)])
    reach = np.broadcast_to(reach, np.shape(counts))
    return float(counts[reach >= least if ties else reach > least].sum())


def exceed_prob(chance: float, sets: float) -> float:
    """1 - (1 - chance) ** sets, stable for tiny chances."""
    if sets <= 0 or chance <= 0:
        return 0.0
    return 1.0 if chance >= 1 else -math.expm1(sets * math.log1p(-chance))
