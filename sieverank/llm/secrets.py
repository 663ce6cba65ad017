"""Secret scanning through an inverted index of trigrams.

Each rule's regular expression is analysed once: a Boolean condition over
trigrams (an OR of ANDs) is derived that every text with a match must meet.
The documents' postings, restricted to the trigrams that some rule asks about,
are built in one scan, and a rule's candidates are the documents in the
intersections of its postings.  Only candidates are searched with the
expression itself; a rule whose expression has no trigram that must occur scans
every document.  Expressions are read by one engine (Java's, on the whole
text); the analysis is conservative, so the index never loses a match.

Postings and conditions use lower case, which serves rules in either case.

All of it is DataFrame expressions.  Positions of matches, which the built-in
functions do not give, are running sums over the pieces between matches and
the matches themselves.

Defined cases: a null text is empty; a document without secrets has zero
counts and empty lists; a null doc_id is kept; rows equal in doc_id and text
each get the same result; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass
from re import _parser as parser

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialise


@dataclass(frozen=True)
class Rule:
    """``pattern`` and the least length of its ``group``; shorter matches are dropped."""

    kind: str
    pattern: str
    group: int
    least: int


#: The base rules, in their order.
BASE = (
    Rule(
        "assign",
        "([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])"
        "[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)",
        2, 12,
    ),
    Rule("access", "AKIA[A-Z0-9]+", 0, 18),
    Rule("hex", "[0-9a-f]+", 0, 16),
)
#: Rules added to them, for further well-known shapes of credentials.
EXTRA = (
    Rule("pem", "-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 1),
    Rule("github", "gh[pousr]_[A-Za-z0-9]+", 0, 40),
    Rule("slack", "xox[abprs]-[A-Za-z0-9-]+", 0, 20),
    Rule("jwt", "eyJ[A-Za-z0-9_-]+[.]eyJ[A-Za-z0-9_-]+[.][A-Za-z0-9_-]+", 0, 30),
)
RULES = BASE + EXTRA

_ANY = frozenset({frozenset()})
_LIMIT = 64


def _reduced(clauses) -> frozenset:
    """Clauses without those implied by a weaker one; anything when there are too many."""
    kept = frozenset(c for c in clauses if not any(d < c for d in clauses))
    return kept if len(kept) <= _LIMIT else _ANY


def _both(a: frozenset, b: frozenset) -> frozenset:
    return _reduced({x | y for x in a for y in b})


def _of_strings(strings: set[str]) -> frozenset:
    return _reduced({frozenset(s[k : k + 3] for k in range(len(s) - 2)) for s in strings})


def _analysed(nodes) -> tuple[set[str] | None, frozenset]:
    """The exact strings of a sequence (None: unbounded), and its condition."""
    exact, condition, whole = {""}, _ANY, True
    for op, value in nodes:
        own: set[str] | None = None
        asks = _ANY
        name = str(op)
        if name == "LITERAL":
            own = {chr(value).lower()}
        elif name == "IN" and all(str(k) == "LITERAL" for k, _ in value):
            own = {chr(v).lower() for _, v in value}
        elif name == "SUBPATTERN":
            own, asks = _analysed(value[3])
        elif name == "BRANCH":
            parts = [_analysed(x) for x in value[1]]
            own = set().union(*(x for x, _ in parts)) if all(x is not None for x, _ in parts) else None
            asks = _reduced(frozenset().union(*(_both(q, _of_strings(x)) if x is not None else q for x, q in parts)))
        elif name in ("MAX_REPEAT", "MIN_REPEAT", "POSSESSIVE_REPEAT"):
            low, high, body = value
            inner, inside = _analysed(body)
            if low == high == 1 or (low, high) == (0, 1):
                own = inner if low else inner | {""} if inner is not None else None
            asks = _both(inside, _of_strings(inner)) if low and inner is not None else inside if low else _ANY
        if own is not None and len(own) * len(exact) <= _LIMIT:
            exact = {a + b for a in exact for b in own}
            continue
        condition = _both(_both(condition, _of_strings(exact)), asks if own is None else _both(asks, _of_strings(own)))
        exact, whole = {""}, False
    return (exact, condition) if whole else (None, _both(condition, _of_strings(exact)))


def trigram_condition(pattern: str) -> frozenset:
    """An OR of ANDs of lower-case trigrams that any match implies.

    A clause without trigrams stands for every text.
    """
    exact, condition = _analysed(parser.parse(pattern))
    return condition if exact is None else _both(condition, _of_strings(exact))


def postings(docs: DataFrame, trigrams: list[str]) -> DataFrame:
    """(doc_id, th, trigram): the documents whose lower-cased text has each trigram."""
    lowered = docs.select("doc_id", "th", F.lower("text").alias("low"))
    listed = F.array_compact(F.array(*(F.when(F.contains("low", F.lit(t)), F.lit(t)) for t in trigrams)))
    return lowered.select("doc_id", "th", F.explode(listed).alias("trigram")).distinct()


def candidates(index: DataFrame, conditions: dict[str, frozenset]) -> DataFrame:
    """(doc_id, th, kinds): documents in the postings' intersections, by rule."""
    at = {t: k for k, t in enumerate(sorted({t for c in conditions.values() for clause in c for t in clause}))}
    flags = [F.max(F.col("trigram") == t).alias(f"t{k}") for t, k in at.items()]
    met = index.groupBy("doc_id", "th").agg(*flags)

    def holds(clauses: frozenset) -> Column:
        every = [_fold([F.col(f"t{at[t]}") for t in sorted(clause)], lambda a, b: a & b) for clause in sorted(clauses, key=sorted)]
        return _fold(every, lambda a, b: a | b)

    kinds = F.array_compact(F.array(*(F.when(holds(c), F.lit(kind)) for kind, c in conditions.items())))
    return met.select("doc_id", "th", kinds.alias("kinds")).where(F.size("kinds") > 0)


def _fold(columns: list[Column], join) -> Column:
    out = columns[0]
    for c in columns[1:]:
        out = join(out, c)
    return out


def _spans(rule: Rule, order: int) -> Column:
    """Array of (start, order, end, kind) of the rule's matches in ``text``."""
    pattern = F.lit(rule.pattern)
    sizes = lambda a: F.transform(a, F.char_length)
    between = sizes(F.split("text", rule.pattern, -1))
    found = sizes(F.regexp_extract_all("text", pattern, F.lit(0)))
    judged = sizes(F.regexp_extract_all("text", pattern, F.lit(rule.group))) if rule.group else found
    steps = F.arrays_zip(between.alias("gap"), found.alias("size"), judged.alias("judged"))
    none = F.expr("cast(array() as array<struct<start:int,ord:int,end:int,kind:string>>)")

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["gap"]
        end = start + x["size"]
        hit = F.struct(start.alias("start"), F.lit(order).alias("ord"), end.alias("end"), F.lit(rule.kind).alias("kind"))
        kept = F.when(x["judged"] >= rule.least, F.array_append(acc["spans"], hit)).otherwise(acc["spans"])
        return F.struct(F.coalesce(end, start).alias("at"), kept.alias("spans"))

    start = F.struct(F.lit(0).alias("at"), none.alias("spans"))
    return F.when(F.col("text").rlike(rule.pattern), F.aggregate(steps, start, step, lambda acc: acc["spans"])).otherwise(none)


def found_secrets(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(doc_id, th, found): all spans of each document, by start and rule order."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))
    order = {r.kind: k for k, r in enumerate(rules)}
    conditions = {r.kind: trigram_condition(r.pattern) for r in rules}
    indexed = {k: c for k, c in conditions.items() if frozenset() not in c}
    full = [r for r in rules if r.kind not in indexed]

    scanned = own.select("doc_id", "th", F.concat(*(_spans(r, order[r.kind]) for r in full), F.expr("cast(array() as array<struct<start:int,ord:int,end:int,kind:string>>)")).alias("scanned"))
    if not indexed:
        return scanned.select("doc_id", "th", F.array_sort("scanned").alias("found"))
    index = materialise(postings(own, sorted({t for c in indexed.values() for clause in c for t in clause})), "postings")
    chosen = materialise(candidates(index, indexed), "candidates")
    same = lambda a, b: a["doc_id"].eqNullSafe(b["doc_id"]) & (a["th"] == b["th"])
    texts = own.join(chosen, same(own, chosen)).select(own["doc_id"], own["th"], "text", "kinds").dropDuplicates(["doc_id", "th"])
    checked = [F.when(F.array_contains("kinds", r.kind), _spans(r, order[r.kind])).otherwise(F.array()) for r in rules if r.kind in indexed]
    verified = materialise(texts.select("doc_id", "th", F.concat(*checked).alias("verified")).where(F.size("verified") > 0), "verified")
    both = scanned.join(verified, same(scanned, verified), "left").select(scanned["doc_id"], scanned["th"], "scanned", "verified")
    merged = F.when(F.col("verified").isNull(), F.col("scanned")).otherwise(F.concat("scanned", F.coalesce("verified", F.array())))
    return both.select("doc_id", "th", F.array_sort(merged).alias("found"))


def secret_report(docs: DataFrame, rules: tuple[Rule, ...] = RULES, base: tuple[Rule, ...] = BASE) -> DataFrame:
    """Counts of the base rules and the spans of all rules, one row per document."""
    kinds = [r.kind for r in base]
    said = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")
    of = lambda kind: F.size(F.filter("found", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    counts = [of(kind) for kind in kinds]
    of_base = F.filter("found", lambda x: x["kind"].isin(kinds))
    return found_secrets(docs, rules).select("doc_id", *counts, F.sha2(said(of_base), 256).alias("base_sha256"), said(F.col("found")).alias("spans"))


def _oracle() -> str:
    quoted = lambda p: "'" + p.replace("'", "''") + "'"
    parts = []
    for k, r in enumerate(RULES):
        parts.append(
            f"select doc_id, th, {k} as ord, '{r.kind}' as kind, unnest(list_transform(generate_series(1, len(f)), lambda i: {{'a': list_sum(list_transform(p[1:i], lambda x: length(x))) + "
            f"coalesce(list_sum(list_transform(f[1:i-1], lambda x: length(x))), 0), 'n': length(f[i]), 'g': length(g[i])}})) as m "
            f"from (select doc_id, th, string_split_regex(text, {quoted(r.pattern)}) as p, regexp_extract_all(text, {quoted(r.pattern)}) as f, "
            f"regexp_extract_all(text, {quoted(r.pattern)}, {r.group}) as g from docs) where len(f) > 0"
        )
    least = " ".join(f"when {k} then {r.least}" for k, r in enumerate(RULES))
    return f"""
with docs as (select row_number() over () as th, doc_id, coalesce(text, '') as text from documents),
hits as ({" union all ".join(parts)}),
spans as (select th, ord, kind, cast(m.a as bigint) as s, cast(m.a + m.n as bigint) as e from hits where m.g >= case ord {least} end),
sums as (
  select th, count(*) filter (ord = 0) as n_assign, count(*) filter (ord = 1) as n_access, count(*) filter (ord = 2) as n_hex,
    coalesce(string_agg(kind || ':' || s || ':' || e, ',' order by s, ord) filter (ord < {len(BASE)}), '') as base,
    string_agg(kind || ':' || s || ':' || e, ',' order by s, ord) as spans
  from spans group by th)
select doc_id, coalesce(n_assign, 0) as n_assign, coalesce(n_access, 0) as n_access, coalesce(n_hex, 0) as n_hex,
  sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans
from docs left join sums using (th)
"""


ORACLE = _oracle()
