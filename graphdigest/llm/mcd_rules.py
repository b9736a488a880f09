"""Quality rules: base thresholds, then robust multivariate outliers among what passes them.

For each language and source, location and scatter of the transformed statistics are minimum-covariance-determinant
estimates: concentration steps that keep the h documents nearest to the present estimate. A step is one grouped
aggregation over a narrow table: documents are counted, with their moments, by group and by bin of their squared
Mahalanobis distance; the bins, at most some hundreds a group, say where the nearest h end; of the bin in which they
end, the share that is missing counts. So no group, however large, meets in one task, and nothing is sampled.

Every language and source has an estimate of its own, whatever its size, shrunk to that of its language as if PRIOR rows
of the language belonged to it; a language's is shrunk to that of all rows in the same way.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from graphdigest.llm import common
from graphdigest.llm.text_stats import base_stats

STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
LEAST_WORDS, MOST_REPEAT = 50, 50  # the contract's base thresholds: words, percent of words
#: Standard deviations (in transformed units) added to every scatter: counts that are mostly zero have no spread in
#: the nearest h, and lengths are no fault. In the order of x0 to x4.
FLOOR = (1.5, 0.1, 0.5, 1.0, 1.0)
P = len(FLOOR)
#: Share of a group that is concentrated on, steps at most, quantile of the chi-square cutoff.
SHARE, STEPS, CUTOFF = 0.75, 8, 0.99999
#: Rows that an estimate's parent counts as; change of the mean log determinant at which the steps end.
PRIOR, SETTLED = 100.0, 1e-3
BINS = 8  # bins of distance for each doubling


def chi2_cdf(x: float, k: int) -> float:
    """Regularised lower incomplete gamma function by its series."""
    if x <= 0:
        return 0.0
    a, z = k / 2, x / 2
    term = total = 1 / a
    n = 0
    while term > total * 1e-15:
        n += 1
        term *= z / (a + n)
        total += term
    return min(1.0, total * math.exp(a * math.log(z) - z - math.lgamma(a)))


@functools.cache
def chi2_quantile(q: float, k: int) -> float:
    low, high = 0.0, 1e3
    for _ in range(100):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_cdf(mid, k) < q else (low, mid)
    return (low + high) / 2


def consistency(share: float) -> float:
    """Makes the covariance of the nearest share of a normal sample that of the whole sample."""
    return share / chi2_cdf(chi2_quantile(share, P), P + 2)


def text_statistics(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source", carry: tuple[str, ...] = ()) -> DataFrame:
    """k, lang, source, the five statistics and x0..x4, their transforms; with the columns named in ``carry``."""
    picked = docs.select(F.col(key).alias("k"), F.col(lang).cast("string").alias("lang"), F.col(source).cast("string").alias("source"), F.col(text).alias("t"), *[F.col(c).alias(f"c_{i}") for i, c in enumerate(carry)])
    carried = [StructField(f"c_{i}", docs.schema[c].dataType) for i, c in enumerate(carry)]
    schema = StructType([StructField("k", docs.schema[key].dataType), StructField("lang", StringType()), StructField("source", StringType()), *carried, *(StructField(s, LongType()) for s in (*STATS, "n_lines"))])

    def counted(batches):
        for part, texts in common.slices(batches, "t"):
            columns = zip(*(base_stats(t)[:6] for t in texts))
            kept = [part.column(i) for i in (0, 1, 2, *range(4, 4 + len(carry)))]
            yield pa.RecordBatch.from_arrays([*kept, *(pa.array(c, pa.int64()) for c in columns)], names=["k", "lang", "source", *[f"c_{i}" for i in range(len(carry))], *STATS, "n_lines"])

    words, chars = F.greatest(F.col("n_words"), F.lit(1)), F.greatest(F.col("word_chars"), F.lit(1))
    x = (
        F.log1p("n_words"),
        F.log(chars / words),
        F.log1p(1000 * F.col("n_symbols") / chars),
        F.log1p(100 * F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1))),
        F.log1p(100 * F.col("n_repeat_words") / words),
    )
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEAT * F.col("n_words"))
    out = picked.mapInArrow(counted, schema)
    return out.withColumns({f"x{i}": e for i, e in enumerate(x)} | {"base_failed": failed}).drop("n_lines")


def _distance():
    """Squared Mahalanobis distance from the group's centre m by its inverse scatter w (row by row)."""
    d = [F.col(f"x{i}") - F.col("m")[i] for i in range(P)]
    return sum(((1 if i == j else 2) * d[i] * d[j] * F.col("w")[i * P + j] for i in range(P) for j in range(i, P)), F.lit(0.0))


def _bin():
    return F.floor(BINS * F.log2(F.greatest("d2", F.lit(1e-6)))).cast("int")


def _moments():
    return [F.count("*").alias("n"), *[F.sum(f"x{i}").alias(f"s{i}") for i in range(P)], *[F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"q{i}{j}") for i in range(P) for j in range(i, P)]]


def _estimate(rows: pd.DataFrame, factor: float) -> tuple[float, list[float], np.ndarray]:
    """Rows, centre and scatter (without the floor) of moments that are weighted by the column f."""
    sums = rows.drop(columns=["gid", "bin"], errors="ignore").multiply(rows["f"], axis=0).sum()
    n = sums["n"]
    mean = np.array([sums[f"s{i}"] for i in range(P)]) / n
    scatter = np.empty((P, P))
    for i in range(P):
        for j in range(i, P):
            scatter[i, j] = scatter[j, i] = factor * (sums[f"q{i}{j}"] / n - mean[i] * mean[j])
    return float(n), mean.tolist(), scatter


def _inverse(scatter: np.ndarray) -> tuple[list[float], float]:
    """Inverse and log determinant of a scatter with the floor."""
    whole = scatter + np.diag(np.square(FLOOR))
    return np.linalg.inv(whole).ravel().tolist(), float(np.linalg.slogdet(whole)[1])


def _concentrated(rows: pd.DataFrame) -> pd.DataFrame:
    rows = rows.sort_values("bin")
    n = rows["n"].to_numpy(dtype=float)
    need = math.ceil(SHARE * n.sum())
    share = np.clip((need - (n.cumsum() - n)) / n, 0, 1)
    _, m, scatter = _estimate(rows.assign(f=share)[share > 0], consistency(min(0.999, need / n.sum())))
    w, det = _inverse(scatter)
    return pd.DataFrame({"gid": [rows["gid"].iloc[0]], "m": [m], "w": [w], "det": [det]})


def _reweighted(rows: pd.DataFrame) -> pd.DataFrame:
    n, m, scatter = _estimate(rows.assign(f=1.0), consistency(0.975))
    return pd.DataFrame({"gid": [rows["gid"].iloc[0]], "n": [n], "m": [m], "s": [scatter.ravel().tolist()]})


def _inverted(batches):
    for b in batches:
        out = [_inverse(np.array(s).reshape(P, P))[0] for s in b.column(3).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(out, pa.list_(pa.float64()))], names=["lang", "source", "m", "w"])


def fit_groups(stats: DataFrame) -> tuple[DataFrame, int]:
    """lang, source, m, w of every language and source in ``stats``, and how many they are."""
    candidates = stats.where("NOT base_failed").select("lang", "source", *[f"x{i}" for i in range(P)])
    level = lambda n, *by: F.to_json(F.struct(F.lit(n).alias("level"), *by))
    groups = common.durable(stats.select("lang", "source").distinct().select("lang", "source", F.lit("all").alias("g0"), level(1, "lang").alias("g1"), level(2, "lang", "source").alias("g2")))
    n_groups = groups.count()
    rows = _with(candidates, groups, n_groups).select(F.explode(F.array("g0", "g1", "g2")).alias("gid"), *[f"x{i}" for i in range(P)])
    start = rows.groupBy("gid").agg(*[F.percentile_approx(f"x{i}", [0.25, 0.5, 0.75], 1000).alias(f"h{i}") for i in range(P)])
    spread = [F.lit(1.0) / (F.pow((F.col(f"h{i}")[2] - F.col(f"h{i}")[0]) / 1.349, 2) + FLOOR[i] ** 2) for i in range(P)]
    centre = common.durable(start.select("gid", F.array(*[F.col(f"h{i}")[1] for i in range(P)]).alias("m"), F.array(*[spread[i] if i == j else F.lit(0.0) for i in range(P) for j in range(P)]).alias("w")))
    before = None
    for _ in range(STEPS):
        binned = _apply(rows, centre, 3 * n_groups).groupBy("gid", _bin().alias("bin")).agg(*_moments())
        centre = common.durable(binned.groupBy("gid").applyInPandas(_concentrated, "gid string, m array<double>, w array<double>, det double"))
        now = centre.agg(F.avg("det")).first()[0]
        if now is None or (before is not None and abs(now - before) < SETTLED):
            break
        before = now
    inside = _apply(rows, centre, 3 * n_groups).where(F.col("d2") <= chi2_quantile(0.975, P)).groupBy("gid").agg(*_moments())
    own = common.durable(inside.groupBy("gid").applyInPandas(_reweighted, "gid string, n double, m array<double>, s array<double>"))
    out = groups
    for i in range(3):
        side = own.select(F.col("gid").alias(f"k{i}"), F.col("n").alias(f"n{i}"), F.col("m").alias(f"m{i}"), F.col("s").alias(f"s{i}"))
        out = out.join(common.sized(side, 3 * n_groups), F.col(f"g{i}") == F.col(f"k{i}"), "left").drop(f"k{i}")
        weight = F.col(f"n{i}") / (F.col(f"n{i}") + PRIOR)
        for c in ("m", "s") if i else ():
            mixed = F.zip_with(f"{c}{i}", f"{c}{i - 1}", lambda a, b: weight * a + (1 - weight) * b)  # noqa: B023
            out = out.withColumn(f"{c}{i}", F.coalesce(mixed, f"{c}{i - 1}"))
    fitted = out.where("s2 IS NOT NULL").select("lang", "source", F.col("m2").alias("m"), F.col("s2").alias("s"))
    return common.durable(fitted.mapInArrow(_inverted, "lang string, source string, m array<double>, w array<double>")), n_groups


def _with(rows: DataFrame, groups: DataFrame, n_groups: int) -> DataFrame:
    g = common.sized(groups.withColumnsRenamed({"lang": "l", "source": "s"}), n_groups)
    return rows.join(g, F.col("lang").eqNullSafe(F.col("l")) & F.col("source").eqNullSafe(F.col("s")), "left").drop("l", "s")


def _apply(rows: DataFrame, centre: DataFrame, n_groups: int) -> DataFrame:
    return rows.join(common.sized(centre, n_groups), "gid").withColumn("d2", _distance())


def judge(stats: DataFrame, fitted: DataFrame, n_groups: int) -> DataFrame:
    """``stats`` with d2 (null if no group could be estimated) and kept."""
    scored = _with(stats, fitted, n_groups).withColumn("d2", _distance()).drop("m", "w")
    return scored.withColumn("kept", ~F.col("base_failed") & F.coalesce(F.col("d2") <= chi2_quantile(CUTOFF, P), F.lit(True)))


def quality_rules(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """One row a row of ``docs``: key, the five statistics, base_failed, kept, distance2.

    A null text has no words and fails the base rules; null languages and sources form groups of their own; repeated
    rows are judged alike (and count as often); a group without rows that pass the base rules has its language's estimate;
    ties in distance share a bin; an empty table gives no rows; other columns aren't read. Texts are read once: the
    statistics are checkpointed, the steps run over them.
    """
    stats = common.durable(text_statistics(docs, key, text, lang, source))
    out = judge(stats, *fit_groups(stats))
    return out.select(F.col("k").alias(key), *STATS, "base_failed", "kept", F.col("d2").alias("distance2"))


def keep_documents(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source") -> DataFrame:
    """The rows of ``docs`` that the rules keep, all their columns unchanged, whatever their names and types.

    The statistics are taken in a first pass for the estimates and again in the filtering pass, so that texts are never
    shuffled. Null and empty texts have no words and go; null languages and sources are groups of their own; repeated
    rows are judged alike; an empty table gives no rows.
    """
    stats = common.durable(text_statistics(docs, key, text, lang, source))
    fitted, n_groups = fit_groups(stats)
    columns = tuple(docs.columns)
    judged = judge(text_statistics(docs, key, text, lang, source, carry=columns), fitted, n_groups)
    return judged.where("kept").select(*[F.col(f"c_{i}").alias(c) for i, c in enumerate(columns)])
