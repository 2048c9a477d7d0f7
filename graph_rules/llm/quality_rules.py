"""Quality rules: two fixed rules, and robust multivariate outliers per language and source.

Counts of each text become a vector of transformed ratios.  A ratio of few words or lines scatters by chance, and by how much follows
from the counts alone (``noise``); so the spread of a row is the scatter of its group plus its own sampling noise.  That also settles
directions in which most texts of a group are constant: they keep the noise and nothing else, no floor is set by hand.

For each group the minimum covariance determinant estimate is found by concentration steps over all rows until the determinant
settles: distances go into fine bins, moments are summed per group and bin (a few hundred rows a group), and the bins that hold the nearest ``SHARE`` of the rows
give the next estimate, scaled to be consistent for normal data.  Sums combine before the shuffle, so a group of any size never meets
in one task.  Each group starts from medians and from classical moments and keeps the smaller determinant; one reweighting step over
the rows within the 0.975 quantile follows.  A (language, source) with few rows uses the estimate of its language, then of all rows; rows
count for a wider group only where some row needs it.  A text is rejected when its squared Mahalanobis distance exceeds the 0.999 quantile of chi-square.

Defined results: null or empty text has no words and fails the base rules; very long texts are counted whole; null language or source is a
group of its own; repeated rows count each; equal determinants take the medians' start; an empty table gives no rows; other columns of
the input are ignored, carried ones keep their names and values.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, functions as F

from ..plans.staging import Staged
from .text_stats import text_counts

MIN_WORDS, MAX_REPEAT_PERCENT = 10, 20
SHARE, MAX_STEPS, SETTLED, MIN_GROUP = 0.75, 30, 0.01, 200
NAMES = ("symbols", "length", "repeats", "marks", "upper", "lines")
_P = len(NAMES)
_BINS = 24.0


def chi2_cdf(x: float, dof: int) -> float:
    """Chi-square distribution function for an even number of degrees of freedom."""
    y = x / 2
    return 1 - math.exp(-y) * sum(y**k / math.factorial(k) for k in range(dof // 2))


def chi2_quantile(share: float, dof: int) -> float:
    lo, hi = 0.0, 1000.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if chi2_cdf(mid, dof) < share else (lo, mid)
    return lo


def consistency(share: float) -> float:
    """Factor that undoes the spread lost by keeping the nearest ``share`` of normal rows."""
    return share / chi2_cdf(chi2_quantile(share, _P), _P + 2) if share < 1 else 1.0


CUT, REWEIGHT = chi2_quantile(0.999, _P), chi2_quantile(0.975, _P)


def vector() -> list[Column]:
    """Transformed ratios; square roots steady shares, the logarithm steadies the word length."""
    words = F.greatest(F.col("n_words"), F.lit(1))
    chars = F.greatest(F.col("word_chars"), F.lit(1))
    return [
        F.sqrt(F.col("n_symbols") / chars),
        F.log(chars / words) / 2,
        F.sqrt(F.col("n_repeat_words") / words),
        F.sqrt(F.col("n_ends_marked") / words),
        F.sqrt(F.col("n_upper") / chars),
        F.sqrt(F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1))),
    ]


def noise() -> list[Column]:
    """Sampling variance of each ratio: the square root of a share of m independent units scatters by 1/(4m) whatever the share.

    A repeat is one unit of ten words, two windows of five; the length of a word scatters by half its mean.
    """
    words = F.greatest(F.col("n_words"), F.lit(1))
    chars = F.greatest(F.col("word_chars"), F.lit(1))
    return [0.25 / chars, 0.0625 / words, 2.5 / words, 0.25 / words, 0.25 / chars, 0.25 / F.greatest(F.col("n_lines"), F.lit(1))]


_MODEL = "grp string, start int, n bigint, center array<double>, scatter array<double>, noise array<double>, precision array<double>, logdet double, fell double"
_COLUMNS = ["grp", "start", "n", "center", "scatter", "noise", "precision", "logdet", "fell"]
_XS, _VS = [f"x{i}" for i in range(_P)], [f"v{i}" for i in range(_P)]
_SUMS = ["n", *[f"s{i}" for i in range(_P)], *[f"q{i}_{j}" for i in range(_P) for j in range(i, _P)]]


def _row(grp, start: int, n: int, center: np.ndarray, scatter: np.ndarray, noise_: np.ndarray, was: float = np.inf) -> tuple:
    whole = scatter + np.diag(noise_)
    logdet = float(np.linalg.slogdet(whole)[1])
    return (grp, start, n, center.tolist(), scatter.ravel().tolist(), list(noise_), np.linalg.inv(whole).ravel().tolist(), logdet, was - logdet)


def _distance() -> Column:
    """Squared distance under the model in the row, with the group's usual noise."""
    d = [F.col(f"x{i}") - F.col("center")[i] for i in range(_P)]
    total = F.lit(0.0)
    for i in range(_P):
        for j in range(i, _P):
            total = total + d[i] * d[j] * F.col("precision")[i * _P + j] * (1 if i == j else 2)
    return F.greatest(total, F.lit(0.0))


def squared_distances(center: np.ndarray, scatter: np.ndarray, x: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Squared distance of each row under its group's scatter and its own noise."""
    d = x - center
    return np.einsum("ij,ij->i", d, np.linalg.solve(scatter.reshape(-1, _P, _P) + v[:, :, None] * np.eye(_P), d[:, :, None])[:, :, 0])


def own_distance() -> Column:
    """``squared_distances`` as a column; not a number without a model."""

    @F.pandas_udf("double")
    def run(*columns: pd.Series) -> pd.Series:
        out, known = np.full(len(columns[0]), np.nan), columns[0].notna().to_numpy()
        if known.any():
            out[known] = squared_distances(*(np.stack(c[known].to_numpy()) for c in columns))
        return pd.Series(out)

    return run("center", "scatter", F.array(*_XS), F.array(*_VS))


def _moments(rows: DataFrame, *keys: str) -> DataFrame:
    sums = [F.sum(x).alias(f"s{i}") for i, x in enumerate(_XS)]
    sums += [F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"q{i}_{j}") for i in range(_P) for j in range(i, _P)]
    return rows.groupBy(*keys).agg(F.count("*").alias("n"), *sums)


def _estimate(sums: np.ndarray) -> tuple[int, np.ndarray, np.ndarray]:
    """Count, mean and covariance from one row of sums, or several added up."""
    total = np.atleast_2d(sums).sum(axis=0)
    n, mean = int(total[0]), total[1: 1 + _P] / total[0]
    cov = np.zeros((_P, _P))
    cov[np.triu_indices(_P)] = total[1 + _P:] / total[0]
    cov = cov + np.triu(cov, 1).T - np.outer(mean, mean)
    np.fill_diagonal(cov, np.maximum(np.diag(cov), 0))
    return n, mean, cov


def nearest_bins(bins: np.ndarray, share: float = SHARE) -> np.ndarray:
    """The rows (bin, count, sums) of the nearest bins, whole ones, until the share is reached."""
    bins = bins[np.argsort(bins[:, 0])]
    return bins[np.cumsum(bins[:, 1]) - bins[:, 1] < share * bins[:, 1].sum()]


def _concentrate(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Next estimate of each (group, start) from the moments of its distance bins."""
    for pdf in batches:
        out = []
        for r in pdf.itertuples():
            bins = np.stack(r.bins)
            total, (n, mean, cov) = int(bins[:, 1].sum()), _estimate(nearest_bins(bins)[:, 1:])
            out.append(_row(r.grp, r.start, total, mean, consistency(n / total) * cov, np.array(r.noise), r.was))
        yield pd.DataFrame(out, columns=_COLUMNS)


def _first(rows: DataFrame, parts: int) -> DataFrame:
    """Two starts a group: medians with quartile spreads, and the classical moments."""
    middle = rows.groupBy("grp").agg(*[F.percentile_approx(x, [0.25, 0.5, 0.75], 1000).alias(f"p{i}") for i, x in enumerate(_XS)],
                                     F.array(*[F.percentile_approx(v, 0.5, 1000) for v in _VS]).alias("noise"))

    def starts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for k in range(len(pdf)):
                r = pdf.iloc[k]
                quart, usual = np.array([r[f"p{i}"] for i in range(_P)], float), np.array(r["noise"], float)
                n, mean, cov = _estimate(r[_SUMS].to_numpy(float))
                out += [_row(r["grp"], 0, n, quart[:, 1], np.diag(np.square((quart[:, 2] - quart[:, 0]) / 1.349)), usual), _row(r["grp"], 1, n, mean, cov, usual)]
            yield pd.DataFrame(out, columns=_COLUMNS)

    return middle.join(_moments(rows, "grp"), "grp").coalesce(parts).mapInPandas(starts, _MODEL)


def robust_models(rows: DataFrame, n_groups: int, max_steps: int = MAX_STEPS) -> Staged:
    """(grp, center, scatter) of each group of ``rows`` (grp, x0.., v0..).

    The determinant falls from step to step; a (group, start) takes part until it falls by less than ``SETTLED``, so ``max_steps`` is a stop that is not met.
    """
    parts = max(4, -(-n_groups // 20_000))  # tasks for the small matrices
    active, settled = Staged(_first(rows, parts), "mcd"), []
    for _ in range(max_steps):
        binned = rows.join(active.df.select("grp", "start", "center", "precision"), "grp").select(
            "grp", "start", *_XS, F.floor(F.log1p(_distance()) * _BINS).cast("int").alias("bin"))
        bins = _moments(binned, "grp", "start", "bin").groupBy("grp", "start").agg(F.collect_list(F.array(*[F.col(c).cast("double") for c in ("bin", *_SUMS)])).alias("bins"))
        new = Staged(bins.join(active.df.select("grp", "start", "noise", F.col("logdet").alias("was")), ["grp", "start"]).coalesce(parts).mapInPandas(_concentrate, _MODEL), "mcd")
        active.drop()
        settled.append(new)
        active = Staged(new.df.where(F.col("fell") >= SETTLED), "mcd-active")
        if active.df.isEmpty():
            break
        settled[-1].df = new.df.where(F.col("fell") < SETTLED)
    done = reduce(DataFrame.unionByName, [t.df for t in settled])
    best = Staged(done.groupBy("grp").agg(F.min_by(F.struct("center", "scatter"), F.struct("logdet", "start")).alias("m")).select("grp", "m.*"), "mcd-best")
    for t in (active, *settled):
        t.drop()
    near = rows.join(best.df, "grp").where(own_distance() <= REWEIGHT)

    def rescaled(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            found = [_estimate(x) for x in pdf[_SUMS].to_numpy(float)]
            yield pd.DataFrame({"grp": pdf["grp"], "center": [m.tolist() for _, m, _ in found], "scatter": [(consistency(0.975) * c).ravel().tolist() for *_, c in found]})

    out = Staged(_moments(near, "grp").coalesce(parts).mapInPandas(rescaled, "grp string, center array<double>, scatter array<double>"), "mcd-reweighted")
    best.drop()
    return out


def apply_quality_rules(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang",
                        source_col: str = "source", carry: tuple[str, ...] = (), cut: float = CUT, min_group: int = MIN_GROUP) -> DataFrame:
    """(doc_id, carried columns, five base counts, base_failed, distance, kept) of every row; no row leaves the task that counted it but for slim statistics."""
    held = {c: f"__c{i}" for i, c in enumerate(carry)}
    named = docs.select(F.col(f"`{id_col}`").alias("doc_id"), *[F.col(f"`{c}`").alias(h) for c, h in held.items()], F.col(f"`{text_col}`").alias("__t"),
                        F.col(f"`{lang_col}`").cast("string").alias("__lang"), F.col(f"`{source_col}`").cast("string").alias("__source"))
    counted = text_counts(named, "doc_id", "__t", (*held.values(), "__lang", "__source"))
    failed = (F.col("n_words") < MIN_WORDS) | (F.lit(100) * F.col("n_repeat_words") > F.lit(MAX_REPEAT_PERCENT) * F.col("n_words"))
    tag = lambda c: F.coalesce(F.concat(F.lit("="), F.col(c)), F.lit("null"))
    base = Staged(counted.select(
        "doc_id", *held.values(), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"),
        F.concat(F.lit("L"), tag("__lang")).alias("g1"), F.concat(F.lit("S"), F.concat_ws("\x1f", tag("__lang"), tag("__source"))).alias("g2"),
        *[x.alias(n) for n, x in zip(_XS, vector(), strict=True)], *[v.alias(n) for n, v in zip(_VS, noise(), strict=True)]), "counts")
    # which estimate a row uses, and which wider groups it therefore counts for
    good = base.df.where("not base_failed")
    per = good.groupBy("g1", "g2").agg(F.count("*").alias("n"))
    wide = per.groupBy("g1").agg(F.sum("n").alias("n1"), F.bool_or(F.col("n") < min_group).alias("thin"))
    sized = Staged(per.join(wide, "g1").select("g1", "g2", "n", F.col("thin").alias("thin"), "n1"), "group-sizes")
    lost = not sized.df.where((F.col("n") < min_group) & (F.col("n1") < min_group)).isEmpty()
    use = sized.df.select(F.col("g2").alias("__g2"), F.when(F.col("n") >= min_group, F.col("g2")).when(F.col("n1") >= min_group, F.col("g1")).otherwise(F.lit("")).alias("use"),
                          F.array_compact(F.array(F.when(F.col("n") >= min_group, F.col("g2")), F.when(F.col("thin") & (F.col("n1") >= min_group), F.col("g1")),
                                                  F.lit("") if lost else F.lit(None).cast("string"))).alias("groups"))
    spread = good.join(use, F.col("g2") == F.col("__g2")).select(F.explode("groups").alias("grp"), *_XS, *_VS)
    models = robust_models(spread, sized.df.count() + sized.df.select("g1").distinct().count() + 1)
    out = base.df.join(use.select("__g2", "use"), F.col("g2") == F.col("__g2"), "left").join(models.df, F.col("use") == F.col("grp"), "left")
    out = out.withColumn("distance", F.when(~F.col("base_failed"), F.nanvl(own_distance(), F.lit(None).cast("double"))))
    return out.select(
        "doc_id", *[F.col(h).alias(c) for c, h in held.items()], "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "distance",
        (~F.col("base_failed") & ~F.coalesce(F.col("distance") > cut, F.lit(False))).alias("kept"))
