"""Removal of lines that many documents share, with two Bloom filters ahead of the exact step.

The first filter remembers line hashes seen once, the second those seen again.  Tasks reduce their lines
to distinct 64-bit hashes with a seen-again flag; the hash space is cut into slices of a bounded number
of hashes, and one task per slice feeds its pair of filters.  Only the second filters leave that
step.  If they fit ``FILTER_BYTES`` together, they are broadcast and probe every line where it is;
otherwise the seen-again hashes stay a table and probe by a semi-join.  Only suspected lines are
shuffled, counted exactly by full text, and the largest document id that holds a line keeps it.  Confirmed
lines with their keepers are broadcast below ``TABLE_BYTES`` and each text is rewritten where it is; a larger table is joined in salted parts.

Defined results: a line's key is the line without ``[\\x20\\x09-\\x0D]`` at both ends and A-Z lower-cased.
Null or empty text: one empty line, kept, text "".  Very long texts are split whole; an empty table gives no rows; columns called n_lines or n_dropped are replaced, others keep their names.  A null id counts as a document below all others.
Rows that repeat an id are one document: they keep or lose a line together.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from ..plans.staging import Staged
from .columns import fresh
from .words import give_back, mix

MIN_CHARS, MIN_DOCS = 40, 5
SLICE_HASHES, FILTER_BYTES, TABLE_BYTES, SALTS, PART = 4_000_000, 64 << 20, 16 << 20, 64, 256
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_SPACES = " \t\n\x0b\f\r"
_TABLE = str.maketrans(_UPPER, _LOWER)
_U = np.uint64


def line_key(line):
    """Key of a line, as a column."""
    return F.translate(F.btrim(line, F.lit(_SPACES)), _UPPER, _LOWER)


class Bloom:
    """A Bloom filter over 64-bit hashes, ``bits`` a power of two."""

    def __init__(self, bits: int, probes: int = 4, data: bytes | None = None):
        self.bits, self.probes = bits, probes
        self.data = np.zeros(bits // 8, np.uint8) if data is None else np.frombuffer(data, np.uint8)

    @classmethod
    def sized(cls, n: int, bits_each: int = 12) -> Bloom:
        return cls(1 << max(9, math.ceil(math.log2(max(1, n) * bits_each))))

    def _places(self, h: np.ndarray) -> Iterator[np.ndarray]:
        a, b = mix(h), mix(h ^ _U(0xA5A5A5A5DEADBEEF)) | _U(1)
        for i in range(self.probes):
            yield (a + _U(i) * b) & _U(self.bits - 1)

    def add(self, h: np.ndarray) -> None:
        for p in self._places(h):
            np.bitwise_or.at(self.data, (p >> _U(3)).astype(np.int64), np.left_shift(1, (p & _U(7)).astype(np.uint8)).astype(np.uint8))

    def has(self, h: np.ndarray) -> np.ndarray:
        out = np.ones(len(h), bool)
        for p in self._places(h):
            out &= (self.data[(p >> _U(3)).astype(np.int64)] >> (p & _U(7)).astype(np.uint8)) & 1 == 1
        return out


def twice_seen(batches: list[tuple[np.ndarray, np.ndarray]]) -> tuple[Bloom, np.ndarray]:
    """The twice-seen filter, and the hashes that it got, from (distinct hashes, seen again there)."""
    once = Bloom.sized(sum(len(h) for h, _ in batches))
    again = []
    for hashes, repeated in batches:
        again.append(hashes[repeated | once.has(hashes)])
        once.add(hashes)
    hits = np.unique(np.concatenate(again)) if again else np.zeros(0, _U)
    twice = Bloom.sized(len(hits), 16)
    twice.add(hits)
    return twice, hits


def _slice_of(h: np.ndarray, n: int) -> np.ndarray:
    return ((h >> _U(32)) % _U(n)).astype(np.int32)


def _lines(docs: DataFrame, min_chars: int) -> DataFrame:
    """(doc_id, key, h) of each distinct long key of each row."""
    keys = F.array_distinct(F.filter(F.transform(F.split("text", "\n", -1), line_key), lambda k: F.char_length(k) >= min_chars))
    return docs.select("doc_id", F.explode(keys).alias("key")).select("doc_id", "key", F.xxhash64("key").alias("h"))


def _filters(lines: DataFrame, n_slices: int) -> DataFrame:
    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def flush() -> Iterator[pa.RecordBatch]:
            if held:
                h, n = np.unique(np.concatenate(held), return_counts=True)
                held.clear()
                where = _slice_of(h, n_slices)
                order = np.argsort(where, kind="stable")
                edges = np.searchsorted(where[order], np.arange(n_slices + 1))
                parts = [order[a:b] for a, b in zip(edges, edges[1:], strict=False)]
                full = [i for i, p in enumerate(parts) if len(p)]
                yield pa.RecordBatch.from_arrays([
                    pa.array(full, pa.int32()), pa.array([h[parts[i]].tobytes() for i in full], pa.binary()),
                    pa.array([(n[parts[i]] > 1).tobytes() for i in full], pa.binary())], names=["slice", "hashes", "again"])

        for batch in batches:
            held.append(batch.column("h").to_numpy(zero_copy_only=False).astype(np.int64).view(_U))
            if sum(map(len, held)) >= SLICE_HASHES:
                yield from flush()
        yield from flush()

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        twice, hits = twice_seen([(np.frombuffer(h, _U), np.frombuffer(a, bool)) for h, a in zip(pdf["hashes"], pdf["again"], strict=True)])
        return pd.DataFrame({"slice": [pdf["slice"].iloc[0]], "bits": [twice.bits], "data": [twice.data.tobytes()], "hits": [hits.view(np.int64)]})

    return lines.select("h").mapInArrow(local, "slice int, hashes binary, again binary").groupBy("slice").applyInPandas(
        merge, "slice int, bits bigint, data binary, hits array<bigint>")


def _without(text: str, gone, min_chars: int) -> tuple[str, int, int]:
    """The text without the lines whose key is ``gone``, its lines before, and how many went."""
    rows = text.split("\n")
    kept = [x for x in rows if len(x) < min_chars or len(k := x.strip(_SPACES).translate(_TABLE)) < min_chars or not gone(k)]
    return "\n".join(kept) if len(kept) < len(rows) else text, len(rows), len(rows) - len(kept)


def repeated_lines(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, filter_bytes: int = FILTER_BYTES,
                   slice_hashes: int = SLICE_HASHES) -> tuple[Staged, DataFrame]:
    """The suspected lines (doc_id, key), staged, and the confirmed keys (key, keeper)."""
    spark = docs.sparkSession
    lines = _lines(docs, min_chars)
    size = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("b")).first()["b"]
    n_slices = max(1, math.ceil(size / (min_chars + 1) / slice_hashes))  # bytes bound the number of long lines
    filters = Staged(_filters(lines, n_slices), "line-filters")
    if filters.df.agg(F.coalesce(F.sum(F.octet_length("data")), F.lit(0)).alias("b")).first()["b"] <= filter_bytes:
        held = {r["slice"]: (r["bits"], r["data"]) for r in filters.df.select("slice", "bits", "data").toLocalIterator()}
        shipped = spark.sparkContext.broadcast(held)

        @F.pandas_udf("boolean")
        def suspected(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
            blooms = {k: Bloom(bits, data=data) for k, (bits, data) in shipped.value.items()}
            for s in batches:
                h = s.to_numpy(np.int64).view(_U)
                where, out = _slice_of(h, n_slices), np.zeros(len(h), bool)
                for k in np.unique(where):
                    if k in blooms:
                        mine = where == k
                        out[mine] = blooms[k].has(h[mine])
                yield pd.Series(out)

        chosen = lines.where(suspected("h"))
    else:
        chosen = lines.join(filters.df.select(F.explode("hits").alias("h")), "h", "left_semi")
    suspects = Staged(chosen.select("doc_id", "key"), "suspected-lines")
    filters.drop()
    confirmed = suspects.df.groupBy("key", "doc_id").agg(F.lit(1).alias("one")).groupBy("key").agg(
        F.count("*").alias("n"), F.max("doc_id").alias("keeper")).where(F.col("n") >= min_docs).select("key", "keeper")
    return suspects, confirmed


def drop_repeated_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS,
                        filter_bytes: int = FILTER_BYTES, slice_hashes: int = SLICE_HASHES, table_bytes: int = TABLE_BYTES) -> DataFrame:
    """``docs`` with ``text_col`` rewritten, and n_lines, n_dropped beside it (they replace columns of these names)."""
    base = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias("text"))
    suspects, confirmed = repeated_lines(base, min_chars, min_docs, filter_bytes, slice_hashes)
    table = Staged(confirmed, "confirmed-lines")
    names = [c for c in docs.columns if c.lower() not in ("n_lines", "n_dropped")]
    own, drop, new = fresh(docs, "__id", "__drop", "__new")
    size = table.df.agg(F.coalesce(F.sum(F.octet_length("key") + 16), F.lit(0)).alias("b")).first()["b"]
    text, given = F.coalesce(F.col(f"`{text_col}`"), F.lit("")), F.col(f"`{id_col}`")
    if size <= table_bytes:  # no text leaves its task
        shipped = docs.sparkSession.sparkContext.broadcast({r["key"]: r["keeper"] for r in table.df.toLocalIterator()})

        given_at, text_at = names.index(id_col), names.index(text_col)

        def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            keepers = shipped.value
            for batch in batches:
                for lo in range(0, batch.num_rows, PART):  # few texts at a time as Python strings
                    part = batch.slice(lo, PART)
                    ids, texts = part.column(given_at).to_pylist(), part.column(text_at).to_pylist()
                    out = [_without(t or "", lambda k, i=i: k in keepers and keepers[k] != i, min_chars) for i, t in zip(ids, texts, strict=True)]
                    columns = [pa.array([o[0] for o in out], pa.string()) if c == text_at else part.column(c) for c in range(part.num_columns)]
                    yield pa.RecordBatch.from_arrays([*columns, pa.array([o[1] for o in out], pa.int64()), pa.array([o[2] for o in out], pa.int64())], names=[*names, "n_lines", "n_dropped"])
                give_back()

        kept = docs.select(*[F.col(f"`{c}`") for c in names])
        done = kept.mapInArrow(rewrite, T.StructType([*(T.StructField(f.name, T.StringType() if f.name == text_col else f.dataType) for f in kept.schema.fields),
                                                      T.StructField("n_lines", T.LongType()), T.StructField("n_dropped", T.LongType())]))
        suspects.drop()
        return done
    else:  # keys in salted parts: a line that a third of the documents hold is spread over tasks
        salt = F.pmod(F.xxhash64("doc_id"), F.lit(SALTS))
        spread = table.df.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(SALTS - 1).cast("bigint"))))
        lost = suspects.df.withColumn("salt", salt.cast("bigint")).join(spread, ["key", "salt"]).where(~F.col("doc_id").eqNullSafe(F.col("keeper")))
        drops = Staged(lost.groupBy("doc_id").agg(F.collect_set("key").alias(drop)), "dropped-lines")
        suspects.drop()
        table.drop()
        joined = docs.select(*[F.col(f"`{c}`") for c in names]).join(drops.df.withColumnRenamed("doc_id", own), given.eqNullSafe(F.col(own)), "left")

        @F.pandas_udf("struct<text string, n_lines bigint, n_dropped bigint>")
        def rewrite(text: pd.Series, gone: pd.Series) -> pd.DataFrame:
            out = [(t, t.count("\n") + 1, 0) if g is None or not len(g) else _without(t, set(g).__contains__, min_chars) for t, g in zip(text, gone, strict=True)]
            return pd.DataFrame(out, columns=["text", "n_lines", "n_dropped"])

        done = joined.withColumn(new, rewrite(text, F.col(drop)))
    return done.select(*[F.col(f"{new}.text").alias(c) if c == text_col else F.col(f"`{c}`") for c in names],
                       F.col(f"{new}.n_lines").alias("n_lines"), F.col(f"{new}.n_dropped").alias("n_dropped"))
