"""Language identification: multinomial naive Bayes over hashed character n-grams.

Training counts the n-grams (1 to 3 code points of the lower-cased text) of a bounded, seeded sample of labelled
rows, of ``TRAIN_ROWS`` expected rows a language; tasks pre-aggregate their counts.  The matrix of
log-probabilities (languages x ``BUCKETS``) is broadcast after a check of its size, and whole texts
are scored in batches: one gather and one grouped sum a language.

Defined results: null or empty text and text without a letter give ``und`` with score 0; so does everything if nothing can be
learned; very long texts are scored whole; ties go to the language that sorts first; repeated rows are scored each; an empty table gives no rows; other columns,
whatever their names, are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

BUCKETS, SIZES, TRAIN_ROWS, SMOOTHING = 1 << 16, (1, 2, 3), 5000, 0.1
MATRIX_BYTES = 256 << 20
_U = np.uint64
_STEPS = [_U(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)]


def held_out(id_col: str = "doc_id") -> Column:
    """The rows of the held-out fold; a null id is not in it."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def ngram_buckets(texts: list[str], buckets: int = BUCKETS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(text number, bucket) of every n-gram, one pair of arrays a size."""
    lowered = [t.lower() for t in texts]
    points = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), "<u4").astype(_U)
    owner = np.repeat(np.arange(len(lowered)), [len(t) for t in lowered])
    h = np.zeros(len(points), _U)
    for k, size in enumerate(SIZES):
        n = len(points) - size + 1
        if n <= 0:
            return
        h = h[:n] * _STEPS[0] + points[size - 1:] * _STEPS[k]
        mixed = (h ^ (h >> _U(29))) * _STEPS[1]
        inside = owner[:n] == owner[size - 1:]
        yield owner[:n][inside], ((mixed >> _U(40)) & _U(buckets - 1)).astype(np.int64)[inside]


def _batches(texts: list[str], size: int = 1 << 19) -> Iterator[tuple[int, list[str]]]:
    lo = 0
    while lo < len(texts):
        hi, n = lo, 0
        while hi < len(texts) and (hi == lo or n + len(texts[hi]) <= size):
            n += len(texts[hi])
            hi += 1
        yield lo, texts[lo:hi]
        lo = hi


def train(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", train_rows: int = TRAIN_ROWS,
          buckets: int = BUCKETS) -> tuple[list[str], np.ndarray]:
    """(languages, matrix of log-probabilities) learned from ``docs`` with text and language."""
    rows = docs.where(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull()).select(
        F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), F.xxhash64(F.lit(5), F.col(id_col)).alias("h"))
    most = MATRIX_BYTES // (buckets * 4)  # languages that the matrix may hold, checked before they are gathered
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).limit(most + 1).collect()}
    langs = sorted(sizes)
    if len(langs) > most:
        raise ValueError(f"more than {most} languages x {buckets} buckets exceed the matrix bound of {MATRIX_BYTES} bytes")
    if not langs:
        return [], np.zeros((0, buckets), np.float32)
    number = {x: i for i, x in enumerate(langs)}
    share = F.create_map(*[F.lit(y) for x in langs for y in (x, min(1.0, train_rows / sizes[x]))])
    sample = rows.where(F.pmod("h", F.lit(1_000_000)) < share[F.col("lang")] * 1_000_000).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(langs) * buckets, np.int64)
        for batch in batches:
            known, texts = [number[x] for x in batch.column("lang").to_pylist()], batch.column("text").to_pylist()
            for lo, part in _batches(texts):
                own = np.array(known[lo: lo + len(part)], np.int64)
                for owner, bucket in ngram_buckets(part, buckets):
                    total += np.bincount(own[owner] * buckets + bucket, minlength=len(total))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["cell", "n"])

    cells = sample.mapInArrow(count, "cell bigint, n bigint").groupBy("cell").agg(F.sum("n").alias("n")).toPandas()
    counts = np.zeros(len(langs) * buckets)
    counts[cells["cell"].to_numpy(np.int64)] = cells["n"].to_numpy(float)
    counts = counts.reshape(len(langs), buckets) + SMOOTHING
    return langs, np.log(counts / counts.sum(axis=1, keepdims=True)).astype(np.float32)


def score_texts(texts: list[str], matrix: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(best language number, its posterior probability under equal priors) of each text."""
    best, prob = np.zeros(len(texts), np.int64), np.zeros(len(texts))
    for lo, part in _batches(texts):
        total = np.zeros((len(matrix), len(part)))
        for owner, bucket in ngram_buckets(part, matrix.shape[1]):
            for i, row in enumerate(matrix):
                total[i] += np.bincount(owner, weights=row[bucket], minlength=len(part))
        hi = lo + len(part)
        best[lo:hi] = total.argmax(axis=0)
        prob[lo:hi] = 1 / np.exp(total - total.max(axis=0)).sum(axis=0)
    return best, prob


def identify(docs: DataFrame, model: tuple[list[str], np.ndarray], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, lang_pred, score) of every row."""
    langs, matrix = model
    shipped = docs.sparkSession.sparkContext.broadcast((langs, matrix))

    @F.pandas_udf("struct<lang_pred string, score double>")
    def predict(texts: pd.Series) -> pd.DataFrame:
        names, m = shipped.value
        best, prob = score_texts(texts.tolist(), m)
        return pd.DataFrame({"lang_pred": np.array(names, object)[best], "score": prob})

    text = F.col(f"`{text_col}`")
    und = F.struct(F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    lettered = F.coalesce(text.rlike(r"\p{L}"), F.lit(False))
    found = F.when(lettered, predict(F.when(lettered, text).otherwise(F.lit("")))).otherwise(und) if langs else und
    return docs.select(F.col(f"`{id_col}`").alias("doc_id"), found.alias("r")).select("doc_id", "r.*")
