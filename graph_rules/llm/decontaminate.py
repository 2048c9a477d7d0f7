"""Short test items inside long documents: MinHash containment search by size class.

An item is the set of its distinct five-word shingles (an item with fewer words is one shingle of its
own width).  A document contains it when at least ``percent`` of the set occurs in the document.  Items
are put into size classes (powers of two); a class sets how many of the smallest hashes (the MinHash
sketch) stand for each item: one more than a contained item of that class can miss, and a margin.  So a
document must hold a known number of an item's sketch, which is tested with a bit table and a sorted
lookup; nothing contained is lost.  Candidates are verified on exact shingle sets in the same pass.

The items are a stated query set: they are shipped to the tasks in blocks of bounded bytes and each block
makes one pass over the documents.

Defined results: null or wordless items and documents match nothing; very long texts are searched whole; an empty table on either
side gives no rows; a document gives a row for each item that it holds; other columns are ignored; repeated rows each give their
row; equal (item_id, text) rows of the items count once.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, functions as F

from .words import chunks, shingle_hashes

WIDTH, PERCENT, MARGIN, BLOCK_BYTES = 5, 75, 8, 32 << 20
_U = np.uint64
_SCHEMA = "doc_id bigint, item_id bigint, n_item_shingles bigint, n_shared bigint"


def _allowed_misses(n: int, percent: int) -> int:
    return n - -(-n * percent // 100)


class ItemIndex:
    """Sketches of a block of items, by shingle width."""

    def __init__(self, items: list[tuple[int, str]], width: int = WIDTH, percent: int = PERCENT):
        self.percent, self.ids, self.sets, self.need = percent, [], [], []
        sketch: dict[int, list[tuple[np.ndarray, int]]] = {}
        for chunk in chunks(pa.array([t for _, t in items], pa.string())):
            start, end, _ = chunk.words()
            words = chunk.hashes(chunk.running(True), start, end)
            cut = np.searchsorted(start, chunk.offsets)
            for i in range(chunk.n):
                own = words[cut[i]: cut[i + 1]]
                if not len(own):
                    continue
                w = min(width, len(own))
                full = np.unique(shingle_hashes(own, w))
                n = len(full)
                ceiling = 1 << max(0, math.ceil(math.log2(n)))
                part = full[: _allowed_misses(ceiling, percent) + MARGIN]
                sketch.setdefault(w, []).append((part, len(self.ids)))
                self.ids.append(items[chunk.lo + i][0])
                self.sets.append(full)
                self.need.append(max(1, len(part) - _allowed_misses(n, percent)))
        self.need = np.array(self.need, np.int64)
        self.tables = {}
        for w, parts in sketch.items():
            keys = np.concatenate([p for p, _ in parts])
            owner = np.concatenate([np.full(len(p), i) for p, i in parts])
            order = np.argsort(keys, kind="stable")
            keys, owner = keys[order], owner[order]
            bits = np.zeros(1 << 20, bool)
            bits[(keys & _U((1 << 20) - 1)).astype(np.int64)] = True
            self.tables[w] = keys, owner, bits

    def matches(self, chunk) -> Iterator[tuple[int, int, int, int]]:
        """(row, item number, item size, shared) of each contained item."""
        start, end, _ = chunk.words()
        words = chunk.hashes(chunk.running(True), start, end)
        cut = np.searchsorted(start, chunk.offsets)
        for w, (keys, owner, bits) in self.tables.items():
            every = shingle_hashes(words, w)
            at = np.flatnonzero(bits[(every & _U((1 << 20) - 1)).astype(np.int64)])
            lo, hi = np.searchsorted(keys, every[at], "left"), np.searchsorted(keys, every[at], "right")
            at = at[hi > lo]
            if not len(at):
                continue
            row = np.searchsorted(cut, at, "right") - 1
            fits = at + w <= cut[row + 1]
            at, row = at[fits], row[fits]
            for r in np.unique(row):
                own = np.unique(every[at[row == r]])
                a, b = np.searchsorted(keys, own, "left"), np.searchsorted(keys, own, "right")
                hit = np.bincount(np.concatenate([owner[x:y] for x, y in zip(a, b, strict=True)]), minlength=len(self.ids))
                possible = np.flatnonzero((hit > 0) & (hit >= self.need))
                if len(possible):
                    have = np.unique(every[cut[r]: cut[r + 1] - w + 1])
                    for i in possible:
                        full = self.sets[i]
                        place = np.minimum(np.searchsorted(have, full), len(have) - 1)
                        both = int((have[place] == full).sum())
                        if 100 * both >= self.percent * len(full):
                            yield chunk.lo + int(r), int(i), len(full), both


def item_blocks(items: DataFrame, item_id: str = "item_id", item_text: str = "text", width: int = WIDTH, percent: int = PERCENT,
                block_bytes: int = BLOCK_BYTES) -> Iterator[Broadcast]:
    """Broadcast indexes of the items, of bounded bytes each."""
    items = items.select(F.col(f"`{item_id}`").cast("bigint").alias("item_id"), F.col(f"`{item_text}`").alias("text")).where("text is not null").distinct()
    total = items.agg(F.coalesce(F.sum(F.octet_length("text") + 16), F.lit(0)).alias("b")).first()["b"]
    n_blocks = max(1, math.ceil(total / block_bytes))
    for block in range(n_blocks):
        rows = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n_blocks)) == block).collect()  # one block
        if rows:
            yield items.sparkSession.sparkContext.broadcast(ItemIndex([(r["item_id"], r["text"]) for r in rows], width, percent))


def contained_items(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text",
                    item_id: str = "item_id", item_text: str = "text", width: int = WIDTH,
                    percent: int = PERCENT, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(doc_id, item_id, n_item_shingles, n_shared, containment) of every contained item."""
    spark = docs.sparkSession
    docs = docs.select(F.col(f"`{id_col}`").cast("bigint").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    out = None
    for index in item_blocks(items, item_id, item_text, width, percent, block_bytes):
        def run(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            ix = index.value
            for batch in batches:
                ids = batch.column("doc_id")
                for chunk in chunks(batch.column("text")):
                    if found := list(ix.matches(chunk)):
                        r, i, n, both = (list(x) for x in zip(*found, strict=True))
                        yield pa.RecordBatch.from_arrays(
                            [ids.take(pa.array(r)), pa.array([ix.ids[k] for k in i], pa.int64()), pa.array(n, pa.int64()), pa.array(both, pa.int64())],
                            names=["doc_id", "item_id", "n_item_shingles", "n_shared"])

        part = docs.mapInArrow(run, _SCHEMA)
        out = part if out is None else out.unionByName(part)
    if out is None:
        out = spark.createDataFrame([], _SCHEMA)
    return out.withColumn("containment", F.col("n_shared") / F.col("n_item_shingles"))


def without_items(docs: DataFrame, items: DataFrame, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = WIDTH,
                  percent: int = PERCENT, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The rows of ``docs``, all columns, that contain no item: a narrow pass a block, so no text is shuffled."""
    at = docs.columns.index(text_col)
    for index in item_blocks(items, item_id, item_text, width, percent, block_bytes):

        def run(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                clean = np.ones(batch.num_rows, bool)
                for chunk in chunks(batch.column(at)):
                    clean[[r for r, *_ in index.value.matches(chunk)]] = False
                yield batch.filter(pa.array(clean))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
