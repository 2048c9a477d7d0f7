"""Near-duplicate classes of documents by one-permutation MinHash.

Every text becomes the set of its distinct five-word shingles.  One hash function fills ``BANDS *
ROWS`` bins with the smallest hash falling into each; an empty bin borrows from the first filled bin
in its own random order (optimal densification).  Bands of bins are buckets.  A bucket proposes only
star edges, from its members to one centre, confirmed on the full sets.  The centre is the member that shares the most buckets with others, the
text the copies are nearest to.  What the stars leave open, a bucket whose
members lie in several components, is settled by comparing members of different components inside a join: large buckets are cut into blocks of
``BLOCK`` members and each pair of blocks is a join key of its own, so no task gets more than a block pair at a time.  A pair is dropped there without a row if the bits of one
set that miss in the other bound their overlap below the similarity, which loses no link, or, for sets of ``LARGE`` shingles and more, whose bitmaps are full, if fewer than
half of the signature agrees (a pair at exactly 75 % fails that with probability below 1e-8).  The few pairs that pass are
confirmed on the full sets.

Texts with equal sets are one class from the start (a grouped minimum), so large groups of copies
never meet in a bucket.

Defined results: no words or null text: empty set, own component; very long texts are shingled whole.  Null id: component null, kept.
Rows that repeat an id share its component; any of their sets may link it.  Ties between centres go by a hash.  An empty table gives no rows; other columns are ignored, carried
ones keep their names and values.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from ..operators.components import connected_components
from ..plans.staging import Staged
from .words import chunks, mix, shingle_sets

BANDS, ROWS, WIDTH, PERCENT, BITS = 28, 4, 5, 75, 2048
BLOCK, LARGE, TASK_PAIRS = 512, 1024, 1_000_000
_U = np.uint64


class OnePermutation:
    """Signatures of ``bands * rows`` bins, and their band keys."""

    def __init__(self, bands: int = BANDS, rows: int = ROWS, seed: int = 11):
        self.bands, self.rows, self.k = bands, rows, bands * rows
        rng = np.random.default_rng(seed)
        self.order = np.argsort(rng.random((self.k, self.k)), axis=1)
        self.steps = rng.integers(1, 2**63, (bands, rows), dtype=np.uint64) * _U(2) + _U(1)
        self.tags = rng.integers(1, 2**63, bands, dtype=np.uint64)

    def signature(self, hashes: np.ndarray) -> np.ndarray:
        """``hashes``: sorted, distinct, not empty."""
        bins = (hashes % _U(self.k)).astype(np.int64)
        out = np.zeros(self.k, _U)
        filled = np.zeros(self.k, bool)
        out[bins[::-1]] = hashes[::-1]  # the smallest of a bin is written last
        filled[bins] = True
        empty = np.flatnonzero(~filled)
        if len(empty):
            order = self.order[empty]
            out[empty] = out[order[np.arange(len(empty)), filled[order].argmax(axis=1)]]
        return out

    def keys(self, signature: np.ndarray) -> np.ndarray:
        bins = signature.reshape(self.bands, self.rows)
        return mix((mix(bins) * self.steps).sum(axis=1, dtype=_U) + self.tags)

    def short(self, signature: np.ndarray) -> np.ndarray:
        """One byte a bin, eight to a word."""
        out = np.zeros(-(-self.k // 8) * 8, np.uint8)
        out[: self.k] = mix(signature).astype(np.uint8)
        return out.view(np.int64)


def _signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def signatures(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, width: int = WIDTH, carry: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, carried columns, n_shingles, set_a, set_b, keys, sig) of every row; set_a and set_b identify the set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        oph = OnePermutation(bands, rows)
        none = np.zeros(0, np.int64)
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                n, a, b, keys, ends, sigs, sends = [], [], [], [], [0], [], [0]
                for _, s in shingle_sets(chunk, width):
                    signature = oph.signature(s) if len(s) else None
                    n.append(len(s))
                    a.append(mix(s).sum(dtype=_U) if len(s) else _U(0))
                    b.append(np.bitwise_xor.reduce(mix(s + _U(0x5851F42D4C957F2D))) if len(s) else _U(0))
                    if len(s):
                        keys.append(oph.keys(signature))
                    sigs.append(oph.short(signature) if len(s) >= LARGE else none)
                    ends.append(ends[-1] + (bands if len(s) else 0))
                    sends.append(sends[-1] + len(sigs[-1]))
                flat = np.concatenate(keys) if keys else np.zeros(0, _U)
                part = batch.slice(chunk.lo, chunk.n)
                yield pa.RecordBatch.from_arrays([
                    *(part.column(c) for c in ("doc_id", *carry)), pa.array(n, pa.int64()),
                    pa.array(_signed(np.array(a, _U))), pa.array(_signed(np.array(b, _U))),
                    pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(_signed(flat))),
                    pa.ListArray.from_arrays(pa.array(sends, pa.int32()), pa.array(np.concatenate(sigs)))],
                    names=["doc_id", *carry, "n_shingles", "set_a", "set_b", "keys", "sig"])

    fields = "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return docs.select("doc_id", *carry, "text").mapInArrow(
        run, f"doc_id bigint{fields}, n_shingles bigint, set_a bigint, set_b bigint, keys array<bigint>, sig array<bigint>")


def bitmap(hashes: np.ndarray, bits: int = BITS) -> np.ndarray:
    """One bit a hash, in words of 64."""
    out = np.zeros(bits // 64, _U)
    at = (hashes >> _U(13)) % _U(bits)
    np.bitwise_or.at(out, (at >> _U(6)).astype(np.int64), _U(1) << (at & _U(63)))
    return out


def _missing(bits: str, cbits: str, words: range) -> Column:
    """At least so many members of one set miss in the other, by some words of their bitmaps; written out so that it compiles."""
    word = lambda c, i: F.get(F.col(c), F.lit(i))
    return reduce(Column.__add__, [F.bit_count(word(bits, i).bitwiseAND(F.bitwise_not(word(cbits, i)))) for i in words])


def _may_reach(percent: int, words: range) -> Column:
    """Whether the bitmaps allow the similarity: neither set may miss more than what it leaves of an overlap of percent / (100 + percent) of both sizes."""
    spare = lambda n: F.lit(100 + percent) * F.col(n) - F.lit(percent) * (F.col("n") + F.col("cn"))
    return (F.lit(100 + percent) * _missing("bits", "cbits", words) <= spare("n")) & (F.lit(100 + percent) * _missing("cbits", "bits", words) <= spare("cn"))


def _differing(words: int, sig: str, csig: str) -> Column:
    """Bins in which two short signatures differ."""

    def one(i: int) -> Column:
        v = F.get(F.col(sig), F.lit(i)).bitwiseXOR(F.get(F.col(csig), F.lit(i)))
        for shift in (4, 2, 1):
            v = v.bitwiseOR(F.shiftrightunsigned(v, shift))
        return F.bit_count(v.bitwiseAND(F.lit(0x0101010101010101)))

    return reduce(Column.__add__, map(one, range(words)))


def full_sets(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, shingles, bits) of every row, both array<bigint>."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column("text")):
                sets = [s for _, s in shingle_sets(chunk, width)]
                ends = np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([
                    batch.column("doc_id").slice(chunk.lo, chunk.n),
                    pa.ListArray.from_arrays(pa.array(ends), pa.array(_signed(np.concatenate(sets)))),
                    pa.ListArray.from_arrays(pa.array(np.arange(0, (len(sets) + 1) * words, words, dtype=np.int32)),
                                             pa.array(_signed(np.concatenate([bitmap(s) for s in sets]))))],
                    names=["doc_id", "shingles", "bits"])

    words = BITS // 64
    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, shingles array<bigint>, bits array<bigint>")


def _confirm(edges: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Roots (ra, rb) of the edges (a, b) whose full sets reach the similarity."""
    left = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb"))
    return (
        edges.join(left, "a").join(right, "b")
        .select("ra", "rb", F.size("sa").alias("na"), F.size("sb").alias("nb"), F.size(F.array_intersect("sa", "sb")).alias("both"))
        .where(F.lit(100) * F.col("both") >= F.lit(percent) * (F.col("na") + F.col("nb") - F.col("both")))
        .select("ra", "rb").distinct())


def _in_blocks(current: DataFrame, block: int) -> tuple[DataFrame, DataFrame]:
    """The members of open buckets as left and right sides of block pairs (bucket, i, j), i <= j."""
    size = current.groupBy("bucket").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    cut = current.join(size, "bucket").withColumn("own", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    left = cut.withColumn("i", F.col("own")).withColumn("j", F.explode(F.sequence("own", F.col("blocks") - 1)))
    right = cut.withColumn("j", F.col("own")).withColumn("i", F.explode(F.sequence(F.lit(0), "own")))
    return left.drop("blocks", "own"), right.drop("blocks", "own")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", bands: int = BANDS, rows: int = ROWS, width: int = WIDTH,
                    percent: int = PERCENT, carry: tuple[str, ...] = (), block: int = BLOCK) -> DataFrame:
    """(doc_id, carried columns, n_shingles, component_id, kept) for every row of ``docs``."""
    held = {c: f"__c{i}" for i, c in enumerate(carry)}
    docs = docs.select(F.col(f"`{id_col}`").cast("bigint").alias("doc_id"), *[F.col(f"`{c}`").alias(h) for c, h in held.items()], F.col(f"`{text_col}`").alias("text"))
    marked = Staged(signatures(docs, bands, rows, width, tuple(held.values())), "signatures")
    rows_ = marked.df
    usable = rows_.where("n_shingles > 0 and doc_id is not null")
    classes = Staged(usable.groupBy("set_a", "set_b").agg(
        F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("keys").alias("keys"), F.first("sig").alias("sig")), "classes")
    entries = classes.df.select("rep", "n", F.explode("keys").alias("bucket"))
    shared = entries.groupBy("bucket").agg(F.count("*").alias("size")).where("size > 1")
    met_ = Staged(entries.join(shared, "bucket"), "met")
    # a member's turn as centre: those that meet the most others first, then by a hash that differs from bucket to bucket
    weight = met_.df.groupBy("rep").agg(F.sum("size").alias("weight"))
    members = Staged(met_.df.drop("size").join(weight, "rep").withColumn(
        "turn", F.xxhash64("bucket", "rep").cast("double") / 2.0**64 + 0.5 - F.col("weight")).drop("weight"), "members")
    met_.drop()
    wanted = members.df.select("rep").distinct()
    picked = docs.select("doc_id", "text").where("doc_id is not null").join(
        wanted.withColumnRenamed("rep", "doc_id"), "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
    sets = Staged(full_sets(picked, width), "sets")
    roots = Staged(wanted.select("rep", F.col("rep").alias("root")), "roots")
    for turn in ("first", "last"):
        now = members.df.join(roots.df, "rep")
        open_ = Staged(now.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.min("turn").alias("top"), F.count("*").alias("size")).where(
            F.col("lo") != F.col("hi")).select("bucket", "top", "size"), "open")
        current = now.join(open_.df.drop("size"), "bucket")
        if turn == "last":
            # an id with several rows has several sets: sizes and bits come from the same one
            current = current.drop("n", "top").join(sets.df.select(F.col("doc_id").alias("rep"), F.size("shingles").alias("n"), "bits"), "rep").join(
                classes.df.select("rep", "sig").groupBy("rep").agg(F.first("sig").alias("sig")), "rep")
            pairs = open_.df.agg(F.coalesce(F.sum(F.col("size") * F.col("size")), F.lit(0)).alias("p")).first()["p"] // 2
            tasks = max(1, min(20_000, -(-pairs // TASK_PAIRS)))  # by comparisons, not by bytes
            at = ["bucket", "i", "j"]
            current, centres = (side.repartition(tasks, *at) for side in _in_blocks(current, block))
        else:
            centres = current.where(F.col("turn") == F.col("top"))
            at = ["bucket"]
        centres = centres.select(*[F.col(c).alias(f"at_{c}") for c in at], F.col("rep").alias("centre"), F.col("n").alias("cn"), F.col("root").alias("croot"),
                                 F.col("turn").alias("cturn"), *([F.col("bits").alias("cbits"), F.col("sig").alias("csig")] if turn == "last" else []))
        near = (F.col("root") != F.col("croot")) & (F.lit(100) * F.least("n", "cn") >= F.lit(percent) * F.greatest("n", "cn"))
        if turn == "last":
            later = (F.col("i") < F.col("j")) | (F.col("turn") > F.col("cturn")) | ((F.col("turn") == F.col("cturn")) & (F.col("rep") > F.col("centre")))
            k = bands * rows
            alike = (F.least(F.size("sig"), F.size("csig")) == 0) | (2 * _differing(-(-k // 8), "sig", "csig") <= k)
            near = later & near & _may_reach(percent, range(6)) & alike & _may_reach(percent, range(BITS // 64))  # cheapest first
        same = reduce(Column.__and__, [F.col(c) == F.col(f"at_{c}") for c in at])
        met = current.join(centres, same & near)
        edges = met.select(F.greatest("rep", "centre").alias("a"), F.least("rep", "centre").alias("b"),
                           F.greatest("root", "croot").alias("ra"), F.least("root", "croot").alias("rb")).distinct()
        found = Staged(_confirm(edges, sets.df, percent), "links")
        if not found.df.isEmpty():
            moved = connected_components(found.df, "ra", "rb").select(F.col("node").alias("root"), F.col("root").alias("to"))
            new = Staged(roots.df.join(moved, "root", "left").select("rep", F.coalesce("to", "root").alias("root")), "roots")
            roots.drop()
            roots = new
        found.drop()
        open_.drop()
    answer = Staged(classes.df.select("set_a", "set_b", "rep", "n").join(roots.df, "rep", "left").select(
        "set_a", "set_b", "n", F.coalesce("root", "rep").alias("component")), "components")
    roots.drop()
    # rows sharing an id pull their classes together
    several = usable.groupBy("doc_id").agg(F.min("set_a").alias("lo"), F.max("set_a").alias("hi")).where("lo <> hi").select("doc_id")
    bridges = Staged(usable.join(several, "doc_id", "left_semi").join(answer.df, ["set_a", "set_b"]).select("doc_id", "component"), "bridges")
    if not bridges.df.isEmpty():
        merged = connected_components(bridges.df.select(F.col("doc_id").alias("a"), F.col("component").alias("b")))
        answer = Staged(answer.df.join(merged.select(F.col("node").alias("component"), "root"), "component", "left").select(
            "set_a", "set_b", "n", F.coalesce("root", "component").alias("component")), "components")
    out = rows_.select("doc_id", *held.values(), "n_shingles", "set_a", "set_b").join(
        answer.df.where("n > 0").select("set_a", "set_b", "component"), ["set_a", "set_b"], "left")
    for t in (members, sets, classes, bridges):
        t.drop()
    return out.select(
        "doc_id", *[F.col(h).alias(c) for c, h in held.items()], "n_shingles",
        F.when(F.col("doc_id").isNull(), None).otherwise(F.coalesce("component", "doc_id")).alias("component_id")).withColumn(
        "kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
