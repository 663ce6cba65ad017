"""Cases that every corpus operator defines: nulls, empty tables, long texts, repeated rows, clashing columns."""

import hashlib
import random
import re
from collections import Counter

from sieverank import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from sieverank.llm import bpe, decontaminate, line_dedup, near_dedup, quality, secrets, token_spans, token_store, tool_calls, warc
from sieverank.llm.store import fresh_path, unused_names

WORD_BPE, BYTE_BPE = (_tokenizer_assets.path(x) for x in ("word_bpe_49k.json", "byte_bpe_50k.json"))
LABELS = "doc_id long, quality int, toxic int"


@pytest.fixture(scope="module")
def odd(spark):
    """Null id, null and empty texts, a row twice, a text of a megabyte, and columns named as operators might name theirs."""
    rnd = random.Random(1)
    long = " ".join("".join(rnd.choice("abcdefgh") for _ in range(rnd.randint(1, 8))) for _ in range(180_000))
    rows = [(1, long), (2, None), (3, ""), (4, "one two three four five six seven"), (4, "one two three four five six seven"), (None, "no id at all here"), (5, " \n\t ")]
    schema = "doc_id long, text string, gone string, did int, th int, _gone int, n int, k int, salt int, `GONE_` string"
    return spark.createDataFrame([(i, t, "g", 7, 8, 9, 10, 11, 12, "h") for i, t in rows], schema)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(4, 1, 0), (None, 1, 0), (5, None, 1)], LABELS)


def texts_of(df):
    return Counter((r.doc_id, r.text) for r in df.collect())


def test_names_are_free_in_any_case(odd):
    assert unused_names(odd, "gone", "GONE", "fresh") == ["gone__", "GONE___", "fresh"]


def test_stages_keep_columns_and_rows(spark, odd, labels):
    bench = spark.createDataFrame([(1, "nothing of the kind is in there")], "item_id long, text string")
    before = texts_of(odd)
    for out in (near_dedup.without_copies(odd), line_dedup.deduplicated(odd), decontaminate.without_leaks(odd, bench), quality.keep_good(odd, labels)):
        assert out.columns == odd.columns
        rows = out.collect()
        assert all((r["gone"], r["did"], r["th"], r["_gone"], r["GONE_"]) == ("g", 7, 8, 9, "h") for r in rows)
        assert not texts_of(out) - before or out.columns and {r.doc_id for r in rows} <= {1, 2, 3, 4, 5, None}
    assert texts_of(near_dedup.without_copies(odd)) == before
    assert texts_of(decontaminate.without_leaks(odd, bench)) == before
    assert texts_of(quality.keep_good(odd, labels)).keys() == {(1, odd.where("doc_id = 1").first().text)}
    for stage in (near_dedup.without_copies, line_dedup.deduplicated, lambda d: decontaminate.without_leaks(d, bench), lambda d: quality.keep_good(d, labels)):
        assert stage(odd.limit(0)).count() == 0


def test_encoders_on_odd_rows(spark, odd):
    words, pieces = Tokenizer.from_file(WORD_BPE), Tokenizer.from_file(BYTE_BPE)
    want = Counter((r.doc_id, len(words.encode(r.text or "", add_special_tokens=False).ids)) for r in odd.collect())
    assert Counter((r.doc_id, r.n_tokens) for r in bpe.encoded_digests(odd, WORD_BPE, 100).collect()) == want
    want = Counter((r.doc_id, len(pieces.encode(r.text or "", add_special_tokens=False).ids) + 1) for r in odd.collect())
    stored = token_store.read_store(spark, token_store.write_store(odd, fresh_path(spark, "t"), BYTE_BPE, sample_docs=3)).collect()
    assert Counter((r.doc_id, r.n_tokens) for r in stored) == want
    order = sorted(stored, key=lambda r: r.start)
    assert [r.start for r in order] == [sum(x.n_tokens for x in order[:k]) for k in range(len(order))] and order[0].doc_id is None
    counts = token_spans.token_counts(odd, BYTE_BPE).groupBy("doc_id").sum("n_tokens").collect()
    assert {r[0]: r[1] for r in counts} == {i: sum(n - 1 for (d, n), c in want.items() for _ in range(c) if d == i) for i in {r.doc_id for r in stored}}
    empty = odd.limit(0)
    assert bpe.encoded_digests(empty, WORD_BPE).count() == token_spans.token_counts(empty, BYTE_BPE).count() == secrets.secret_report(empty).count() == 0


def test_tokens_per_section_by_the_library(spark):
    """Spans of the library's own tokens, allocated one by one."""
    tokenizer = Tokenizer.from_file(BYTE_BPE)
    rnd = random.Random(3)
    rows = [(k, "\n".join("".join(rnd.choice("ab é漢\t.,'s") for _ in range(rnd.randint(0, 14))) for _ in range(rnd.randint(1, 5)))) for k in range(25)]
    docs = spark.createDataFrame([(i, t, "src") for i, t in rows], "doc_id long, text string, source string")
    for rule in ("first", "last"):
        got = Counter()
        for r in token_spans.token_counts(docs, BYTE_BPE, ("source", "text"), rule=rule).collect():
            got[r.doc_id, r.field, r.section] += r.n_tokens
        want = Counter()
        for i, t in rows:
            whole = f"src\n{t}"
            starts = [0]  # of sections, in bytes
            for line in whole.split("\n")[:-1]:
                starts.append(starts[-1] + len(line.encode()) + 1)
            at = 0
            for token in tokenizer.encode(whole, add_special_tokens=False).tokens:
                place = at if rule == "first" else at + len(token) - 1  # one character of a token is one byte
                section = max(k for k, s in enumerate(starts) if s <= place)
                want[(i, "source", 0) if section == 0 else (i, "text", section - 1)] += 1
                at += len(token)
        assert +got == +want


def test_likelihood_ratio_by_plain_counting(spark):
    """Scores, threshold and verdicts from counts over hashed buckets, kept in dictionaries."""
    import numpy as np

    from sieverank.llm import kernel

    rnd = random.Random(8)
    word = lambda pool: rnd.choice(pool)
    good, junk = [f"w{k}" for k in range(30)], [f"z{k}" for k in range(30)]
    rows = [(i, " ".join(word(good if i % 3 else junk) for _ in range(rnd.randint(15, 60)))) for i in range(80)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0), 0) for i in range(0, 60)], LABELS)
    rules = quality.Rules(buckets=512)

    def grams(text):
        w = kernel.Words(*kernel.utf8(__import__("pyarrow").array([text])))
        hashes = w.hashes()
        return [int(x % 512) for x in quality._grams(w, hashes)[0]]

    hashed = {r.doc_id: r.h for r in docs.selectExpr("doc_id", "xxhash64(doc_id) as h").collect()}
    trusted = sorted(hashed[i] for i in range(60) if i % 3)
    place = {h: k for k, h in enumerate(trusted)}
    raw, target = Counter(), Counter()
    for i, t in rows:
        raw.update(grams(t))
        if i < 60 and i % 3 and place[hashed[i]] % 2 == 0:
            target.update(grams(t))
    weight = lambda b: np.log((target[b] + 1) / (sum(target.values()) + 512)) - np.log((raw[b] + 1) / (sum(raw.values()) + 512))
    score = {i: float(np.mean([weight(b) for b in grams(t)])) for i, t in rows}
    failed = {i: len(t.split()) < 20 for i, t in rows}
    held = [score[i] for i in range(60) if i % 3 and place[hashed[i]] % 2 == 1 and not failed[i]]
    low, middle = np.quantile(held, rules.quantile), np.median(held)
    threshold = low - rules.margin * (middle - low)
    got = {r.doc_id: r for r in quality.quality(docs, labels, rules).collect()}
    for i, _ in rows:
        assert got[i].score == pytest.approx(score[i], abs=1e-5)
        assert got[i].n_repeat_words or got[i].base_failed == failed[i]
        if abs(score[i] - threshold) > 1e-4 and not got[i].base_failed:
            assert got[i].kept == (score[i] >= threshold)


def test_pipeline_is_its_stages_by_brute_force(spark):
    """Line dedup, near copies and leaks done again in plain Python, each on what its predecessor kept."""
    word = re.compile(r"[^\x20\x09-\x0D]+")
    rnd = random.Random(6)
    text = lambda: "\n".join(" ".join(rnd.choice("abcdefghijkl") * rnd.randint(2, 5) for _ in range(9)) for _ in range(4))
    rows = [(i, text()) for i in range(20)]
    rows += [(20 + i, t.replace("aa", "ab", 1)) for i, t in rows[:6]] + [(30, rows[7][1] + "\n" + rows[8][1].split("\n")[0])]
    item = " ".join(f"bench{k}" for k in range(12))
    rows.append((31, rows[9][1].split("\n")[0][::-1] + " " + item))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    seen, lines = [], {}
    for i, t in rows:
        keep = []
        for raw in t.split("\n"):
            s = raw.strip()
            near = any(o == s or min(len(o), len(s)) >= 16 and _one_edit(o, s) for o in seen) if s else False
            keep += [] if near else [raw]
            seen += [s] if s else []
        lines[i] = "\n".join(keep)
    out = line_dedup.deduplicated(docs)
    assert {r.doc_id: r.text for r in out.collect()} == lines
    sets = {i: (lambda w: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())(word.findall(t.lower())) for i, t in lines.items()}
    root = {i: i for i in sets}

    def find(x):
        return x if root[x] == x else find(root[x])

    for a in sets:
        for b in sets:
            if a < b and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]) > 0:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    kept = {i for i in sets if find(i) == i}
    out = near_dedup.without_copies(out)
    assert {r.doc_id for r in out.collect()} == kept
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    out = decontaminate.without_leaks(out, bench)
    assert {r.doc_id for r in out.collect()} == kept - {31}
    ids = {r.doc_id: r.ids_sha256 for r in bpe.encoded(out, WORD_BPE).collect()}
    library = Tokenizer.from_file(WORD_BPE)
    plain = {i: hashlib.sha256(b"".join(x.to_bytes(4, "little") for x in library.encode(lines[i], add_special_tokens=False).ids)).hexdigest() for i in kept - {31}}
    assert ids == plain


def _one_edit(a, b):
    if abs(len(a) - len(b)) > 1:
        return False
    if len(a) == len(b):
        return sum(x != y for x, y in zip(a, b)) <= 1
    a, b = sorted((a, b), key=len)
    return any(b[:k] + b[k + 1 :] == a for k in range(len(b)))


def test_long_lines_within_one_edit(spark):
    line = "".join(random.Random(2).choice("abcdefgh ") for _ in range(20_000)).strip()
    rows = [(1, line), (2, line[:9000] + "#" + line[9001:]), (3, line[:12_345] + line[12_346:]), (4, line[:50] + "##" + line[52:]), (5, line + "!")]
    got = {(r.doc_id, r.kept_doc_id) for r in line_dedup.line_decisions(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(2, 1), (3, 1), (5, 1)}


def test_tool_call_arguments_keep_their_types(spark):
    schema = [
        {"name": "x", "type": "integer", "required": True, "minimum": 0}, {"name": "y", "type": "string", "min_length": 2},
        {"name": "o", "type": "object", "properties": [{"name": "b", "type": "string", "required": True}, {"name": "a", "type": "array", "items": "integer"}]},
    ]
    cases = {
        '{"y":"ab","x":1.0}': ("", '{"x":1,"y":"ab"}'),
        '{"x":"1"}': ("x is no integer", '{"x":"1"}'),
        '{"x":1,"y":5}': ("y is no string", '{"x":1,"y":5}'),
        '{"x":1,"x":2}': ("arguments not an object", "null"),
        '{"x":1} more': ("arguments not an object", "null"),
        '{"x":1}],[2': ("arguments not an object", "null"),
        '{"x":1},{"x":2}': ("arguments not an object", "null"),
        '{"x":1e999}': ("arguments not an object", "null"),
        '{"x":-1,"o":{"b":"z","a":[1,"2"]}}': ("x too small; o.a has an item that is no integer", '{"o":{"a":[1,"2"],"b":"z"},"x":-1}'),
        '{"o":{"c":1}, "x":null}': ("x is no integer; o.b missing; o.unknown parameter", '{"o":{"c":1},"x":null}'),
    }
    calls = spark.createDataFrame([(1, f"c{k}", k, "f", text) for k, text in enumerate(cases)], "conv_id long, call_id string, turn long, name string, arguments string")
    results = spark.createDataFrame([], "conv_id long, call_id string, turn long, content string")
    needs = spark.createDataFrame([], "conv_id long, call_id string, needed string")
    got = {r.call_id: (r.faults, r.canonical) for r in tool_calls.link(calls, results, needs, {"f": schema}).collect()}
    for k, (faults, canonical) in enumerate(cases.values()):
        assert got[f"c{k}"] == (faults, f'{{"arguments":{canonical},"id":"c{k}","name":"f","result":null}}')


def test_a_conversation_of_5000_turns(spark):
    turns = spark.range(5000).selectExpr("1L as conv_id", "id as turn", "if(id % 2 = 0, 'user', 'assistant') as role", "concat('t', id) as text")
    got = tool_calls.linked_turns(turns).selectExpr("count(*) as n", "max(level) as top", "count_if(level = turn / 2) as right").first()
    assert tuple(got) == (2500, 2499, 2500)


def test_every_archive_has_its_task(spark):
    pages = spark.range(400).selectExpr("id as page_id", "cast(null as string) as url", "repeat(cast(hash(id) as string), 300) as html", "id as path")
    archives = warc.write_archives(pages, fresh_path(spark, "w"), archive_bytes=2000)
    read = warc.read_archives(archives)
    assert archives.count() > 8 and read.rdd.getNumPartitions() == archives.count() and read.count() == 400
