"""Token counts of fields and sections, from one encoding of each whole document.

The fields of a document are laid end to end, a separator between them, and
the whole is encoded once.  Tokens of a byte-level vocabulary spell the bytes of
the text one after the other, so each token's span is a running sum of token
lengths.  Sections are the lines of each field (their line feed included, as
is the separator after a field's last line).  Spans and sections are both
ordered, so they are joined as intervals by merging; a token that crosses
borders is allocated whole, by one of three rules:

``first``     to the section that holds its first byte (the default),
``last``      to the section that holds its last byte,
``majority``  to the section that holds most of its bytes, the earliest of equals.

Counts of all sections add up to the count of the whole document.

Defined cases: a null field is empty; a section may be empty of tokens; a
document without text has one empty section per field (a separator's tokens
count for the field before it); repeated rows each give their sections; rows
with a null doc_id keep it; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import ship
from . import kernel, pieces
from .library import description, library

_SECTIONS = "doc_id long, field string, section long, start long, end long, n_tokens long, n_crossing long, doc_tokens long"


def allocate(lengths: np.ndarray, borders: np.ndarray, rule: str) -> tuple[np.ndarray, np.ndarray]:
    """Per section, tokens allocated and, of these, tokens that cross a border.

    ``lengths`` are bytes per token, ``borders`` the sections' ends, ascending.
    """
    end = np.cumsum(lengths)
    start = end - lengths
    first = np.minimum(np.searchsorted(borders, start, side="right"), len(borders) - 1)
    last = np.minimum(np.searchsorted(borders, np.maximum(end - 1, start), side="right"), len(borders) - 1)
    crossing = np.flatnonzero(last > first)
    chosen = last if rule == "last" else first.copy()
    if rule == "majority":
        for t in crossing:
            cuts = np.clip(np.concatenate(([start[t]], borders[first[t] : last[t] + 1])), start[t], end[t])
            chosen[t] = first[t] + int(np.argmax(np.diff(cuts)))
    elif rule not in ("first", "last"):
        raise ValueError(f"no such rule: {rule}")
    return np.bincount(chosen, minlength=len(borders)), np.bincount(chosen[crossing], minlength=len(borders))


def _counter(tokenizer, fields: list[str], separator: str, rule: str):
    gap = separator.encode()

    def run(batches):
        known = library(tokenizer)
        sizes = known.lengths
        for part in kernel.slices(batches, fields[-1], pieces.SLICE_BYTES // 2):
            columns = [pc.fill_null(part.column(f), "") for f in fields]
            whole = columns[0] if len(columns) == 1 else pc.binary_join_element_wise(*columns, separator)
            encoded = known.encode(whole)
            out: list[list[np.ndarray]] = [[] for _ in range(7)]
            per_row = []
            texts = [[x.as_buffer().to_pybytes() if x.as_buffer() is not None else b"" for x in c] for c in columns]
            for row, ids in enumerate(encoded):
                ends, names, numbers, at, points = [], [], [], 0, [0]
                point = 0
                for k, field in enumerate(fields):
                    raw = texts[k][row]
                    lines = raw.split(b"\n")
                    for n, line in enumerate(lines):
                        tail = b"\n" if n + 1 < len(lines) else gap if k + 1 < len(fields) else b""
                        at += len(line) + len(tail)
                        point += len((line + tail).decode("utf-8", "replace"))
                        ends.append(at), names.append(k), numbers.append(n), points.append(point)
                borders = np.array(ends, dtype=np.int64)
                counts, crossing = allocate(sizes[ids], borders, rule)
                per_row.append(len(ends))
                for to, value in zip(out, (names, numbers, points[:-1], points[1:], counts, crossing, np.full(len(ends), len(ids)))):
                    to.append(np.asarray(value, dtype=np.int64))
            flat = [np.concatenate(x) if x else np.empty(0, np.int64) for x in out]
            rows = pa.array(np.repeat(np.arange(part.num_rows), per_row))
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").take(rows), pa.array(fields).take(pa.array(flat[0])), *(pa.array(x) for x in flat[1:])],
                names=[x.split()[0] for x in _SECTIONS.split(", ")],
            )

    return run


def token_counts(docs: DataFrame, tokenizer_path: str, fields: tuple[str, ...] = ("text",), separator: str = "\n", rule: str = "first") -> DataFrame:
    """One row per document, field and line: character span and tokens.

    ``start`` and ``end`` are code points in the joined fields, end exclusive.
    """
    spark = docs.sparkSession
    ship(spark)
    tokenizer = spark.sparkContext.broadcast(description(tokenizer_path))
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *(F.col(f).cast("string").alias(f) for f in fields))
    return picked.mapInArrow(_counter(tokenizer, list(fields), separator, rule), _SECTIONS)
