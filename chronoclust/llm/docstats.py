"""Counts over whole texts that quality rules and the quality classifier share."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.workers import tidy
from .textblocks import blocks, mix, words

_SPACES = b" \t\n\r\x0b\x0c"
_CONT = bytes(range(0x80, 0xC0))
_SYMBOLS = b"#*$%&|<>"
_UPPER = bytes(range(65, 91))
_DIGITS = b"0123456789"
_STOPS = b".,;:!?"

#: Every count is a long.
COUNTS = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_distinct_words", "n_upper", "n_digits", "n_stops", "n_cries", "n_long_words")


def counts(column: pa.Array) -> Iterator[np.ndarray]:
    """For each block of rows an array (rows, len(COUNTS))."""
    for _, _, data, offsets in blocks(column):
        rows = len(offsets) - 1
        out = np.zeros((rows, len(COUNTS)), np.int64)
        w = words(data, offsets)
        out[:, 0] = np.diff(w.row_at)
        row = np.repeat(np.arange(rows), out[:, 0])
        salt = mix((row + 1).astype(np.uint64))
        key = np.sort(mix(w.hash + salt))
        first = np.concatenate((np.ones(min(1, len(key)), bool), key[1:] != key[:-1]))
        # distinct words of a row: first occurrences, found in hash order
        order = np.argsort(mix(w.hash + salt), kind="stable")
        out[:, 6] = np.bincount(row[order][first], minlength=rows) if len(order) else 0
        tri, inside = w.shingles(3)
        if len(tri):
            tri = mix(tri + salt[: len(tri)])
            at = np.flatnonzero(inside)
            order = at[np.argsort(tri[at], kind="stable")]
            same = tri[order][1:] == tri[order][:-1]
            twice = np.zeros(len(w.hash) + 2, bool)
            twice[order[1:][same]] = True
            twice[order[:-1][same]] = True
            covered = twice.copy()
            covered[1:] |= twice[:-1]
            covered[2:] |= twice[:-2]
            out[:, 5] = np.bincount(row[covered[: len(row)]], minlength=rows)
        out[:, 11] = np.bincount(row[(w.end - w.start) > 14], minlength=rows)
        text = data.tobytes()
        for i in range(rows):
            b = text[offsets[i] : offsets[i + 1]]
            solid = b.translate(None, _SPACES)
            letters = solid.translate(None, _CONT)
            lines = [x for x in b.split(b"\n") if x.strip()]
            out[i, 1] = len(letters)
            out[i, 2] = len(letters) - len(letters.translate(None, _SYMBOLS))
            out[i, 3] = len(lines)
            out[i, 4] = len(lines) - len(set(lines))
            out[i, 7] = len(letters) - len(letters.translate(None, _UPPER)) + sum(map(b.count, _LATIN_UPPER)) * (b"\xc3" in b)
            out[i, 8] = len(letters) - len(letters.translate(None, _DIGITS))
            out[i, 9] = len(letters) - len(letters.translate(None, _STOPS))
            out[i, 10] = b.count(b"!")
        yield out


_LATIN_UPPER = [bytes((0xC3, x)) for x in (0x80, 0x87, 0x88, 0x89, 0x8A, 0x91, 0x93, 0x96, 0x9A, 0x9C)]


def with_counts(docs: DataFrame, keep: dict[str, str], text_col: str) -> DataFrame:
    """Columns ``keep`` (name: SQL type) of ``docs`` and the counts of its text; a null text is empty. A text that is
    kept itself is sent to the workers once."""
    n, kept = len(keep), list(keep)
    at = kept.index(text_col) if text_col in keep else n
    picked = docs.select(*[F.col(c).cast(t).alias(c) for c, t in keep.items()], *([F.col(text_col).alias("__text")] if at == n else []))

    def run(batches):
        for batch in batches:
            found = list(counts(batch.column(at)))
            table = np.concatenate(found) if found else np.zeros((0, len(COUNTS)), np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *[pa.array(table[:, i]) for i in range(len(COUNTS))]], names=[*keep, *COUNTS])

    return picked.mapInArrow(tidy(run), ", ".join([f"`{c}` {t}" for c, t in keep.items()] + [f"{c} long" for c in COUNTS]))
