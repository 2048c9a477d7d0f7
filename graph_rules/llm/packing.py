"""Packing of token sequences into windows of fixed length by exact complements.

Only the histogram of piece lengths (at most ``capacity`` counts) reaches the driver.  Lengths are taken
from long to short; a gap is filled by a single length, else a pair, else a triple whose sum is exactly
the gap, as many windows at a time as the availability counts allow.  What is left is placed
best-fit, longest first, again in bulk.  The plan says for each length which ranks go to which windows, so its
size does not depend on the number of documents; pieces get their rank by counts of (task, length)
and look up their place.

Every length is tried as the third of a triple, so a complement that the counts allow is never missed.

A document is its token ids and then ``end_id``.  Defined results: null or empty text is one piece of ``end_id``; only documents longer than
``capacity`` are cut, however long, and the short piece, if any, comes first; repeated rows are packed each; pieces of one length are
interchangeable, their ranks follow task and arrival; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import json
import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window, functions as F

from ..plans.staging import Staged
from .words import give_back

CAPACITY, END_ID = 2048, 0


class Tokens:
    """Token ids of texts by a ``tokenizers`` file; a byte-level BPE runs on a faster encoder of the same vocabulary."""

    _cache: dict[str, Tokens] = {}

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.slow = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.special = [t["content"] for t in spec.get("added_tokens") or []]
        self.fast = self._fast(spec)

    @classmethod
    def load(cls, path: str) -> Tokens:
        if path not in cls._cache:
            cls._cache[path] = cls(path)
        return cls._cache[path]

    def _fast(self, spec: dict):
        pre = spec.get("pre_tokenizer") or {}
        if spec["model"].get("type") != "BPE" or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space") or spec.get("normalizer"):
            return None
        import tiktoken
        from graph_rules._tokenizer_assets import PATTERN

        printable = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that stand for themselves in a byte-level file
        back = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in printable)}
        ranks = {bytes(back[c] for c in t): i for t, i in spec["model"]["vocab"].items() if t not in self.special}
        fast = tiktoken.Encoding("same-vocabulary", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        probe = "Words, 123 words' ends \n\n  été ñ\t中文 \U0001f600 x=1;  "
        return fast if fast.encode_ordinary(probe) == self.slow.encode(probe, add_special_tokens=False).ids else None

    def ids(self, text: str) -> list[int]:
        if self.fast is None or any(s in text for s in self.special):
            return self.slow.encode(text, add_special_tokens=False).ids
        return self.fast.encode_ordinary(text)


def cut_points(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, end) of the pieces of a document of ``n`` ids."""
    first = n % capacity or min(n, capacity)
    return [(0, first), *((s, s + capacity) for s in range(first, n, capacity))]


def tokenize(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False,
             id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pieces (doc_id, piece, start, length, ids_crc32, ids) with the writing task and the rank among its pieces of one length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens, seen, task = Tokens.load(tokenizer), np.zeros(capacity + 1, np.int64), TaskContext.get().partitionId()
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                rows = []
                for doc, text in zip(part.column("doc_id").to_pylist(), part.column("text"), strict=True):
                    ids = np.array([*tokens.ids(text.as_py() or ""), end_id], "<u4")
                    for k, (a, b) in enumerate(cut_points(len(ids), capacity)):
                        raw = ids[a:b].tobytes()
                        rows.append((doc, k, a, b - a, zlib.crc32(raw), task, int(seen[b - a]), raw if with_ids else None))
                        seen[b - a] += 1
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
            give_back()

    types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary()]
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "task", "rank", "ids"]
    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(
        run, "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint, task int, rank bigint, ids binary")


class Plan:
    """Windows for a histogram of lengths: rows (length, first rank, end rank, first window, offset)."""

    def __init__(self, counts: dict[int, int], capacity: int = CAPACITY):
        self.capacity = capacity
        self.left = np.zeros(capacity + 1, np.int64)
        for n, c in counts.items():
            self.left[n] = c
        self.used = np.zeros(capacity + 1, np.int64)
        self.rows: list[tuple[int, int, int, int, int]] = []
        self.windows = 0
        self._pairs: np.ndarray | None = None
        for n in range(capacity, 0, -1):
            while self.left[n] and (fill := self._complement(n)) is not None:
                need = defaultdict(int)
                for x in (n, *fill):
                    need[x] += 1
                many = min(int(self.left[x]) // k for x, k in need.items())
                self._open((n, *fill), many)
        self._best_fit()

    def _take(self, n: int, many: int, window: int, offset: int) -> None:
        self.rows.append((n, int(self.used[n]), int(self.used[n]) + many, window, offset))
        self.used[n] += many
        self.left[n] -= many
        if not self.left[n]:
            self._pairs = None

    def _open(self, lengths: tuple[int, ...], many: int) -> int:
        at, first = 0, self.windows
        for n in lengths:
            self._take(n, many, first, at)
            at += n
        self.windows += many
        return at

    def _has(self, *lengths: int) -> bool:
        return all(self.left[x] >= lengths.count(x) for x in lengths)

    def _pair(self, n: int, gap: int, third: tuple[int, ...] = ()) -> tuple[int, int] | None:
        a = np.arange(gap - 1, (gap - 1) // 2, -1)
        for x in a[(self.left[a] > 0) & (self.left[gap - a] > 0)]:
            if self._has(n, int(x), gap - int(x), *third):
                return int(x), gap - int(x)
        return None

    def _complement(self, n: int) -> tuple[int, ...] | None:
        gap = self.capacity - n
        if gap == 0:
            return ()
        if self._has(n, gap):
            return (gap,)
        if gap >= 2 and (pair := self._pair(n, gap)):
            return pair
        if gap >= 3:
            if self._pairs is None:
                there = (self.left > 0).astype(np.float64)
                self._pairs = np.rint(np.convolve(there, there)[: self.capacity + 1]) > 0
            a = np.arange(gap - 2, 0, -1)
            for x in a[(self.left[a] > 0) & self._pairs[gap - a]]:
                if pair := self._pair(n, gap - int(x), (int(x),)):
                    return int(x), *pair
        return None

    def _best_fit(self) -> None:
        gaps: dict[int, list[tuple[int, int]]] = defaultdict(list)  # gap: (first window, windows)
        for n in range(self.capacity, 0, -1):
            while self.left[n]:
                g = min((g for g, w in gaps.items() if g >= n and w), default=None)
                if g is None:
                    many, fill = int(self.left[n]), self.capacity // n
                    first = self.windows
                    for shape, k in ((fill, many // fill), (many % fill, 1)):
                        if shape and k:
                            first = self.windows
                            if rest := self.capacity - self._open((n,) * shape, k):
                                gaps[rest].append((first, k))
                    continue
                first, k = gaps[g].pop()
                many = min(k, int(self.left[n]))
                self._take(n, many, first, self.capacity - g)
                if many < k:
                    gaps[g].append((first + many, k - many))
                if g > n:
                    gaps[g - n].append((first, many))


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` (as ``tokenize`` gives them, staged) with sequence_id and offset, without task and rank."""
    by_task = pieces.groupBy("task", "length").agg(F.count("*").alias("n"))
    before = by_task.select("task", "length", (F.sum("n").over(Window.partitionBy("length").orderBy("task")) - F.col("n")).alias("before"))
    counts = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most ``capacity`` rows
    rows = sorted(Plan(counts, capacity).rows)
    shipped = pieces.sparkSession.sparkContext.broadcast(np.array(rows, np.int64).reshape(-1, 5))

    @F.pandas_udf("struct<sequence_id bigint, offset bigint>")
    def place(length: pd.Series, rank: pd.Series) -> pd.DataFrame:
        plan = shipped.value
        n, r = length.to_numpy(np.int64), rank.to_numpy(np.int64)
        i = np.searchsorted((plan[:, 0] << 48) + plan[:, 1], (n << 48) + r, "right") - 1
        return pd.DataFrame({"sequence_id": plan[i, 3] + r - plan[i, 1], "offset": plan[i, 4]})

    placed = pieces.join(before, ["task", "length"]).withColumn("__at", place("length", F.col("rank") + F.col("before")))
    return placed.select(*[c for c in pieces.columns if c not in ("task", "rank")], F.col("__at.sequence_id").alias("sequence_id"), F.col("__at.offset").alias("offset"))


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False,
                   id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Tokenise, cut and pack ``docs``: a row a piece, with its ids if asked for."""
    pieces = Staged(tokenize(docs, tokenizer, capacity, end_id, with_ids, id_col, text_col), "pieces").df
    packed = pack(pieces, capacity)
    return packed if with_ids else packed.drop("ids")


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, pieces) with the pieces' document, offset and ids in order; a window holds at most ``capacity`` ids."""
    return packed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "doc_id", "piece", "length", "ids"))).alias("pieces"))
