"""Line deduplication over a corpus by a deletion-neighbourhood join.

A line is a ``\\n``-separated part of a text, compared without ASCII white space
at its ends; lines that are then empty take no part.  Lines are ordered by
(doc_id, hash of the text, line number).  A line is dropped when an earlier one
equals it or, both having at least ``min_chars`` code points, differs from it by
one edit (one code point put in, taken out or replaced).  Whether that earlier
line is dropped itself does not matter.

All of it is DataFrame expressions.  For a length class m (lines of m and of
m - 1 code points) and a cut of m into segments, a line's key for a segment
hashes everything outside it, counted from the front before it and from the
back after it.  Two lines within one edit share the key of the segment that
holds the edit; when segments are single characters the keys are exactly the
hashed deletion variants (a shorter line being a variant itself), and any two
lines that share one are within one edit.  So the neighbourhood is emitted in
refinements, each only for lines that shared a key in the one before: halves
for every distinct line, sixteenths, sixteenths of these as long as they have
more than sixteen characters, then single characters inside the stretch that
holds the edit.  A line of m characters costs 16 m a refinement, log m of them.  Groups need their earliest line only, so a
group of any size costs one aggregate and no pairs; the edit distance of each
line and its group's earliest is verified before it counts.  Joins with whole
tables are merge joins at every size, so that plans do not change with it.

Defined cases: a null text has no lines; a null doc_id comes first; rows equal
in doc_id and text count as one document and are rewritten alike; an empty
table gives an empty result; other columns pass through ``deduplicated`` as
they are, except ``n_chars``, which is counted anew where it exists.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialise, unused_names

MIN_CHARS = 16
_FINE = 16
_NO_ID = -(2**63)
_PLACE = ["did", "th", "line_no"]


def _identified(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)).alias("did"), F.xxhash64(text).alias("th"), text.alias("text"))


def _bound(j, m: Column, parts: int) -> Column:
    return F.floor(m * j / parts).cast("int")


def _outside(line: Column, m: Column, j, parts: int) -> Column:
    """Hash of ``line`` without the ``j``-th of ``parts`` segments of class ``m``."""
    nxt = j + 1
    number = j if isinstance(j, Column) else F.lit(j)
    return F.xxhash64(number.cast("int"), m.cast("int"), F.left(line, _bound(j, m, parts)), F.right(line, m - _bound(nxt, m, parts)))


def _lines(docs: DataFrame) -> DataFrame:
    parts = _identified(docs).select("did", "th", F.posexplode(F.split("text", "\n", -1)).alias("line_no", "raw"))
    return parts.select("did", "th", "line_no", F.btrim("raw", F.lit(" \t\n\x0b\f\r")).alias("s")).where("s <> ''")


def _shared(keyed: DataFrame, key: list[str]) -> DataFrame:
    """Rows of ``keyed`` whose key occurs more than once."""
    many = materialise(keyed.groupBy(*key).agg(F.count("*").alias("n_key")).where("n_key > 1").drop("n_key"), "line-keys")
    return keyed.join(many, key, "left_semi")


def dropped_lines(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(did, th, line_no, kind, kept_did, kept_line_no) of each dropped line."""
    n, s = F.col("n"), F.col("s")
    halves = [F.when(n >= min_chars, _outside(s, n + up, j, 2)).alias(f"k{up}{j}") for up in (0, 1) for j in (0, 1)]
    lines = _lines(docs).withColumn("n", F.char_length("s"))
    lines = materialise(lines.select(*_PLACE, "n", F.xxhash64("s").alias("h1"), F.xxhash64(F.lit(1), "s").alias("h2"), *halves), "lines")

    names = ["k00", "k01", "k10", "k11"]
    texts = materialise(
        lines.groupBy("h1", "h2").agg(F.min(F.struct(*_PLACE)).alias("first"), F.count("*").alias("copies"), *(F.min(k).alias(k) for k in names)), "distinct-lines"
    )
    coarse = texts.where("k00 is not null").select("h1", "h2", "first", F.explode(F.array(*names)).alias("key"))
    likely = materialise(_shared(coarse, ["key"]).select("h1", "h2", "first.*").distinct(), "likely-lines")
    near = _near(docs, likely)

    twice = texts.where("copies > 1").select("h1", "h2", "first")
    found = materialise(
        twice.join(near, ["h1", "h2"], "full").select("h1", "h2", F.coalesce("lead", "first").alias("kept"), F.col("lead").isNotNull().alias("edited")), "repeated"
    )
    hit = lines.select(*_PLACE, "h1", "h2").join(found.hint("merge"), ["h1", "h2"]).where(F.struct(*_PLACE) != F.col("kept"))
    return hit.select(*_PLACE, F.when(F.col("edited"), "near").otherwise("exact").alias("kind"), F.col("kept.did").alias("kept_did"), F.col("kept.line_no").alias("kept_line_no"))


def _narrower(level: DataFrame) -> DataFrame:
    """Each stretch ``inner`` of a line cut into sixteenths, with a key for all that lies outside each."""
    width = F.col("width")
    rows = level.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(_FINE - 1))))
    low, high = _bound(F.col("j"), width, _FINE), _bound(F.col("j") + 1, width, _FINE)
    inner = F.substr("inner", low + 1, F.char_length("inner") - low - (width - high))
    key = F.xxhash64("key", "j", F.left("inner", low), F.right("inner", width - high))
    return rows.where(high > low).select("h1", "h2", *_PLACE, (high - low).alias("width"), inner.alias("inner"), key.alias("key"))


def _near(docs: DataFrame, likely: DataFrame) -> DataFrame:
    """(h1, h2, lead): lines with an earlier one within one edit, and the earliest."""
    wanted = likely.groupBy("did", "th").agg(F.collect_list(F.struct("line_no", "h1", "h2")).alias("wanted"))
    wanted = materialise(wanted, "wanted-lines")
    texts = _identified(docs).join(wanted.hint("merge"), ["did", "th"]).select("did", "th", F.split("text", "\n", -1).alias("parts"), F.explode("wanted").alias("w"))
    texts = texts.select("did", "th", "w.*", F.btrim(F.col("parts")[F.col("w.line_no")], F.lit(" \t\n\x0b\f\r")).alias("s"))
    texts = materialise(texts.dropDuplicates(["h1", "h2"]), "likely-texts")

    classes = texts.withColumn("m", F.explode(F.array(F.char_length("s"), F.char_length("s") + 1)))
    level = classes.select("h1", "h2", *_PLACE, F.col("m").alias("width"), F.col("s").alias("inner"), F.xxhash64("m").alias("key"))
    fine = None
    while True:
        level = materialise(_shared(_narrower(level), ["key"]), "fine-lines")
        ready = level.where(F.col("width") <= _FINE)
        fine, level = ready if fine is None else fine.union(ready), level.where(F.col("width") > _FINE)
        if level.isEmpty():
            break

    variants = fine.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("width") - 1)))
    rest = F.xxhash64("o", F.left("inner", F.col("o")), F.right("inner", F.col("width") - F.col("o") - 1))
    variants = materialise(_shared(variants.select("h1", "h2", *_PLACE, "key", rest.alias("variant")), ["key", "variant"]), "variants")
    place = F.struct(*_PLACE, "h1", "h2")
    leads = materialise(variants.groupBy("key", "variant").agg(F.min(place).alias("lead")), "leads")
    met = variants.join(leads, ["key", "variant"]).where(place != F.col("lead")).select("h1", "h2", "lead").distinct()
    own, other = texts.select("h1", "h2", "s"), texts.select(F.col("h1").alias("l1"), F.col("h2").alias("l2"), F.col("s").alias("ls"))
    sure = met.join(own, ["h1", "h2"]).join(other, (F.col("lead.h1") == F.col("l1")) & (F.col("lead.h2") == F.col("l2"))).where(F.levenshtein("s", "ls", 1) >= 0)
    return materialise(sure.groupBy("h1", "h2").agg(F.min(F.struct("lead.did", "lead.th", "lead.line_no")).alias("lead")), "near-lines")


def _doc_id(column: str) -> Column:
    return F.when(F.col(column) != _NO_ID, F.col(column))


def line_decisions(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """One row per dropped line: where it stood and which earlier line it repeats."""
    out = dropped_lines(docs, min_chars)
    return out.select(_doc_id("did").alias("doc_id"), F.col("line_no").cast("long").alias("line_no"), "kind", _doc_id("kept_did").alias("kept_doc_id"), F.col("kept_line_no").cast("long").alias("kept_line_no")).distinct()


def deduplicated(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """``docs`` with the dropped lines taken out of each text; every row stays."""
    did, th, gone = unused_names(docs, "did", "th", "gone")
    lost = dropped_lines(docs, min_chars).groupBy("did", "th").agg(F.collect_set("line_no").alias("gone"))
    lost = materialise(lost.toDF(did, th, gone), "dropped")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    keyed = docs.withColumns({did: F.coalesce(F.col("doc_id").cast("long"), F.lit(_NO_ID)), th: F.xxhash64(text)})
    joined = keyed.join(lost.hint("merge"), [did, th], "left")
    left = F.array_join(F.filter(F.split("text", "\n", -1), lambda line, k: ~F.array_contains(gone, k)), "\n")
    out = joined.withColumns({"text": F.when(F.col(gone).isNull(), F.col("text")).otherwise(left)})
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col(gone).isNull(), F.col("n_chars")).otherwise(F.char_length("text")).cast(docs.schema["n_chars"].dataType))
    return out.select(docs.columns)


ORACLE = f"""
with lines as (
  select doc_id, text, cast(i - 1 as bigint) as line_no, trim(parts[i], ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)) as s
  from (select doc_id, text, string_split(coalesce(text, ''), chr(10)) as parts, unnest(generate_series(1, len(string_split(coalesce(text, ''), chr(10))))) as i from documents)
), used as (select doc_id, line_no, s from lines where s <> ''),
firsts as (select s, min((doc_id, line_no)) as first, length(s) as n from used group by s),
near as (
  select b.s, min(a.first) as lead from firsts a join firsts b
  on b.n between a.n - 1 and a.n + 1 and a.first < b.first and a.n >= {MIN_CHARS} and b.n >= {MIN_CHARS}
  and left(a.s, 8) = left(b.s, 8) and levenshtein(a.s, b.s) = 1 group by b.s
  union all
  select b.s, min(a.first) from firsts a join firsts b
  on b.n between a.n - 1 and a.n + 1 and a.first < b.first and a.n >= {MIN_CHARS} and b.n >= {MIN_CHARS}
  and right(a.s, 8) = right(b.s, 8) and levenshtein(a.s, b.s) = 1 group by b.s
), leads as (select s, min(lead) as lead from near group by s)
select doc_id, line_no, case when lead is null then 'exact' else 'near' end as kind,
  coalesce(lead, first)[1] as kept_doc_id, coalesce(lead, first)[2] as kept_line_no
from used join firsts using (s) left join leads using (s) where (doc_id, line_no) <> coalesce(lead, first)
"""
