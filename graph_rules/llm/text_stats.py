"""Counts of whole texts, vectorised over chunks; the inputs of quality rules and the quality score."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .words import Chunk, chunks, mix, shingle_hashes

SYMBOLS = b"#*$%&|<>"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
          "n_lines", "n_upper", "n_digits", "n_punct", "n_distinct_words", "n_capital_words", "n_chars_all", "n_short_words", "n_ends_marked")
_U = np.uint64


def _flag(members: bytes) -> np.ndarray:
    out = np.zeros(256, np.int64)
    out[list(members)] = 1
    return out


_SYMBOL = _flag(SYMBOLS)
_UPPER = _flag(bytes(range(65, 91)))
_DIGIT = _flag(bytes(range(48, 58)))
_PUNCT = _flag(b"!\"'(),-./:;?@[\\]^_`{}~+=")
_CODE_POINT = np.array([0 if 0x80 <= b < 0xC0 else 1 for b in range(256)], np.int64)


def _per_text(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(flags)])
    return total[offsets[1:]] - total[offsets[:-1]]


def _repeats(keys: np.ndarray, owner: np.ndarray) -> np.ndarray:
    """For each (owner, key): whether it occurs more than once; bit 2: whether earlier too. Owners come in order."""
    both = mix(keys + mix(owner.astype(_U)))
    order = np.argsort(both, kind="stable")
    ordered = both[order]
    same = np.zeros(len(both) + 1, bool)
    same[1:-1] = ordered[1:] == ordered[:-1]
    out = np.zeros(len(both), np.int8)
    out[order] = (same[:-1] | same[1:]).astype(np.int8) + 2 * same[:-1].astype(np.int8)
    return out


def count_texts(chunk: Chunk) -> np.ndarray:
    """One row of ``COUNTS`` a text."""
    data, offsets, n = chunk.data, chunk.offsets, chunk.n
    out = np.zeros((n, len(COUNTS)), np.int64)
    start, end, text = chunk.words()
    running = chunk.running(False)
    words = chunk.hashes(running, start, end)
    points = np.concatenate([[0], np.cumsum(_CODE_POINT[data])])
    sizes = points[end] - points[start]
    count = lambda keep: np.bincount(text[keep], minlength=n)
    out[:, 0] = np.bincount(text, minlength=n)
    out[:, 1] = np.bincount(text, weights=sizes, minlength=n)
    out[:, 2] = _per_text(_SYMBOL[data], offsets)
    # lines end at \n and at the end of a text
    newline = np.flatnonzero(data == 10)
    owner = np.searchsorted(offsets, newline, "right") - 1
    line_end = np.concatenate([newline, offsets[1:]])
    line_text = np.concatenate([owner, np.arange(n)])
    line_start = np.concatenate([newline + 1, offsets[:-1]])
    start_text = line_text  # a line begins after each \n and at each text's start
    by_start = np.lexsort((line_start, start_text))
    by_end = np.lexsort((line_end, line_text))
    line_start, line_end, line_text = line_start[by_start], line_end[by_end], line_text[by_end]
    filled = np.searchsorted(start, line_end) > np.searchsorted(start, line_start)
    a, b, own = line_start[filled], line_end[filled], line_text[filled]
    out[:, 3] = np.bincount(own[(_repeats(chunk.hashes(running, a, b), own) & 2) > 0], minlength=n)
    width = 5
    if len(words) >= width:
        whole = np.flatnonzero(text[width - 1:] == text[: len(text) - width + 1])
        repeated = whole[(_repeats(shingle_hashes(words, width)[whole], text[whole]) & 1) > 0]
        change = np.zeros(len(words) + 1, np.int64)
        np.add.at(change, repeated, 1)
        np.add.at(change, repeated + width, -1)
        out[:, 4] = count(np.cumsum(change)[:-1] > 0)
    out[:, 5] = np.bincount(line_text, minlength=n)
    upper = _UPPER[data]
    out[:, 6] = _per_text(upper, offsets)
    out[:, 7] = _per_text(_DIGIT[data], offsets)
    out[:, 8] = _per_text(_PUNCT[data], offsets)
    out[:, 9] = out[:, 0] - count((_repeats(words, text) & 2) > 0)
    if len(words):
        out[:, 10] = count(upper[start] > 0)
    out[:, 11] = points[offsets[1:]] - points[offsets[:-1]]
    out[:, 12] = count(sizes <= 3)
    if len(words):
        last = data[end - 1]
        out[:, 13] = count((_SYMBOL[last] + _PUNCT[last] > 0) & (last != ord(".")) & (last != ord(",")))
    return out


def text_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, carried columns, COUNTS) of every row; null text counts as empty."""
    chosen = docs.select(F.col(id_col).alias("doc_id"), *[F.col(f"`{c}`") for c in carry], F.col(text_col).alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("__text")):
                found = count_texts(chunk)
                part = batch.slice(chunk.lo, chunk.n)
                yield pa.RecordBatch.from_arrays(
                    [*(part.column(c) for c in ("doc_id", *carry)), *(pa.array(found[:, i]) for i in range(len(COUNTS)))],
                    names=["doc_id", *carry, *COUNTS])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in chosen.schema.fields if f.name != "__text")
    return chosen.mapInArrow(run, fields + "".join(f", {c} bigint" for c in COUNTS))
