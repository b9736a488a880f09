"""Quality by a document classifier and hierarchical empirical Bayes over hosts and paths.

A logistic classifier on the bytes and base statistics of whole texts is fitted to a bounded sample of the labelled
rows. Its probabilities over all documents, summed by path and host in grouped aggregations, give beta posteriors: a
host is shrunk to the global rate, a path to its host, each by a concentration estimated from the spread between
hosts and between the paths of a host (method of moments). A document's log-odds are the classifier's likelihood
ratio and the prior of its path.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from graphdigest.llm import common
from graphdigest.llm.text_stats import base_stats

#: Labelled rows that the classifier is fitted to at most: those whose hashed key is smallest.
SAMPLE = 12_000
#: Ridge penalty, Newton steps, bounds of the concentrations and of the classifier's log-odds.
RIDGE, STEPS, LEAST_KAPPA, MOST_KAPPA, MOST_LOGIT = 1.0, 12, 1.0, 1e6, 12.0
N_FEATURES = 256 + 8


def features(texts: list[str | None]) -> np.ndarray:
    """Square roots of byte shares, and transformed statistics."""
    out = np.zeros((len(texts), N_FEATURES))
    for i, text in enumerate(texts):
        raw = (text or "").encode()
        words, chars, symbols, dup, repeat, lines, kinds = base_stats(text)
        n, c = max(words, 1), max(chars, 1)
        out[i, :256] = np.sqrt(np.bincount(np.frombuffer(raw, dtype=np.uint8), minlength=256) / max(len(raw), 1))
        out[i, 256:] = (np.log1p(words) / 10, words < 50, np.log(c / n) / 3, np.log1p(1000 * symbols / c) / 7, dup / max(lines, 1), repeat / n, repeat > 0.5 * n, kinds / n)
    return out


@dataclass(frozen=True)
class Classifier:
    weights: np.ndarray
    bias: float
    rate: float  # share of good rows it was fitted to

    def logits(self, texts: list[str | None]) -> np.ndarray:
        return np.clip(features(texts) @ self.weights + self.bias, -MOST_LOGIT, MOST_LOGIT)


def _logit(p: float) -> float:
    return float(np.log(p / (1 - p)))


def fit_logistic(x: np.ndarray, y: np.ndarray) -> Classifier:
    """Newton's method with a ridge penalty; without rows, or with one class, a constant near that class's rate."""
    rate = (y.sum() + 0.5) / (len(y) + 1)
    if len(y) == 0 or y.min() == y.max():
        return Classifier(np.zeros(N_FEATURES), _logit(rate), rate)
    mean = x.mean(0)
    z = np.c_[x - mean, np.ones(len(x))]
    penalty = np.diag(np.r_[np.full(N_FEATURES, RIDGE), 1e-6])
    b = np.r_[np.zeros(N_FEATURES), _logit(rate)]
    loss = lambda b: np.logaddexp(0, z @ b).sum() - y @ (z @ b) + b @ penalty @ b / 2
    for _ in range(STEPS):
        p = 1 / (1 + np.exp(-np.clip(z @ b, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p) + 1e-9)[:, None]).T @ z + penalty, z.T @ (p - y) + penalty @ b)
        size, now = 1.0, loss(b)
        while size > 1e-4 and loss(b - size * step) > now:
            size /= 2
        b = b - size * step
        if np.abs(size * step).max() < 1e-6:
            break
    return Classifier(b[:-1], float(b[-1] - mean @ b[:-1]), rate)


def fit(docs: DataFrame, labels: DataFrame, key: str, text: str, label: str) -> Classifier:
    """Fitted to at most SAMPLE labelled rows; of these, features, never texts, come to the driver."""
    one = labels.where(F.col(key).isNotNull() & F.col(label).isNotNull()).groupBy(F.col(key).alias("lk")).agg(F.max(label).alias("y"))
    chosen = one.orderBy(F.xxhash64(F.col("lk").cast("string")), "lk").limit(SAMPLE)
    joined = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).join(F.broadcast(chosen), F.col("k") == F.col("lk"))
    joined = joined.groupBy("k").agg(F.max("t").alias("t"), F.max("y").cast("double").alias("y")).select("t", "y")  # a document counts once

    def featured(batches):
        for part, texts in common.slices(batches, "t"):
            flat = pa.array(features(texts).astype(np.float32).ravel())
            offsets = pa.array(np.arange(len(texts) + 1, dtype=np.int32) * N_FEATURES)
            yield pa.RecordBatch.from_arrays([part.column(1), pa.ListArray.from_arrays(offsets, flat)], names=["y", "x"])

    rows = joined.mapInArrow(featured, "y double, x array<float>").toArrow()  # a row a labelled key, SAMPLE at most
    x = rows["x"].combine_chunks().flatten().to_numpy() if rows.num_rows else np.zeros(0)
    return fit_logistic(x.reshape(-1, N_FEATURES).astype(np.float64), rows["y"].to_numpy().astype(np.float64))


def evidence(docs: DataFrame, classifier: Classifier, text: str, host: Column, path: Column, carry: tuple[str, ...]) -> DataFrame:
    """host, path, logit and the carried columns as c_0, c_1 and so on."""
    names = [f"c_{i}" for i in range(len(carry))]
    picked = docs.select(F.coalesce(host.cast("string"), F.lit("")).alias("host"), F.coalesce(path.cast("string"), F.lit("")).alias("path"), F.col(text).alias("t"), *[F.col(c).alias(n) for c, n in zip(carry, names)])

    def scored(batches):
        for part, texts in common.slices(batches, "t"):
            kept = [part.column(i) for i in (0, 1, *range(3, 3 + len(carry)))]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(classifier.logits(texts))], names=["host", "path", *names, "logit"])

    text_type, number = StringType(), DoubleType()
    form = [StructField("host", text_type), StructField("path", text_type), *[StructField(n, docs.schema[c].dataType) for c, n in zip(carry, names)], StructField("logit", number)]
    return picked.mapInArrow(scored, StructType(form))


def _kappa(groups: float, total: float, squares: float, between: float, rate: float) -> float:
    """Concentration of a beta prior from the weighted squares between groups (analysis of variance)."""
    within = rate * (1 - rate)
    spread = total - squares / max(total, 1)
    tau = (between - (groups - 1) * within) / spread if spread > 0 else 0.0
    return float(np.clip(within / tau - 1 if tau > 0 else MOST_KAPPA, LEAST_KAPPA, MOST_KAPPA))


def site_priors(scored: DataFrame) -> tuple[DataFrame, int, float]:
    """Posterior rates of every path (host, path, n_path, host_rate, path_rate), how many they are, and the global rate."""
    p = 1 / (1 + F.exp(-F.col("logit")))
    paths = common.durable(scored.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum(p).alias("s")))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("hn"), F.sum("s").alias("hs"))
    whole = hosts.agg(F.count("*").alias("g"), F.sum("hn").alias("n"), F.sum("hs").alias("s"), F.sum(F.col("hn").cast("double") * F.col("hn")).alias("nn"), F.sum(F.col("hs") * F.col("hs") / F.col("hn")).alias("ss")).first()
    if not whole["n"]:
        return paths.select("host", "path", F.col("n").alias("n_path"), F.lit(0.5).alias("host_rate"), F.lit(0.5).alias("path_rate")), 0, 0.5
    rate = float(np.clip(whole["s"] / whole["n"], 1e-6, 1 - 1e-6))
    host_kappa = _kappa(whole["g"], whole["n"], whole["nn"], whole["ss"] - rate * whole["s"], rate)
    both = paths.join(common.sized(hosts.withColumnRenamed("host", "h"), whole["g"]), F.col("host") == F.col("h")).drop("h")
    inner = both.agg(F.count("*").alias("g"), F.sum(F.col("n").cast("double") * F.col("n") / F.col("hn")).alias("share"), F.sum(F.col("s") * F.col("s") / F.col("n") - F.col("n") * F.pow(F.col("hs") / F.col("hn"), 2)).alias("between")).first()
    within, spread = rate * (1 - rate), whole["n"] - inner["share"]
    tau = (inner["between"] - (inner["g"] - whole["g"]) * within) / spread if spread > 0 else 0.0
    path_kappa = float(np.clip(within / tau - 1 if tau > 0 else MOST_KAPPA, LEAST_KAPPA, MOST_KAPPA))
    host_rate = (host_kappa * rate + F.col("hs")) / (host_kappa + F.col("hn"))
    out = both.withColumn("host_rate", host_rate).withColumn("path_rate", (path_kappa * F.col("host_rate") + F.col("s")) / (path_kappa + F.col("n")))
    return common.durable(out.select("host", "path", F.col("n").alias("n_path"), "host_rate", "path_rate")), inner["g"], rate


def posterior(scored: DataFrame, priors: DataFrame, n_paths: int, rate: float) -> DataFrame:
    """``scored`` with n_path, host_rate, path_rate, score (posterior probability of good) and kept (at least one half)."""
    side = common.sized(priors.withColumnsRenamed({"host": "h", "path": "q"}), n_paths)
    joined = scored.join(side, (F.col("host") == F.col("h")) & (F.col("path") == F.col("q"))).drop("h", "q")
    odds = F.col("logit") - _logit(rate) + F.log(F.col("path_rate") / (1 - F.col("path_rate")))
    return joined.withColumn("score", 1 / (1 + F.exp(-odds))).withColumn("kept", F.col("score") >= 0.5)


def _site(docs: DataFrame, host: Column | None, path: Column | None) -> tuple[Column, Column]:
    return (F.col("source") if host is None else host), (F.col("lang") if path is None else path)


def classify(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", host: Column | None = None, path: Column | None = None) -> DataFrame:
    """One row a row of ``docs``: key, host, path, logit, n_path, host_rate, path_rate, score, kept.

    ``host`` and ``path`` default to the source and the language, the site structure of a table without URLs. Null
    hosts and paths are the empty one; a null text has the features of an empty one; repeated labels of a key count
    once, the best; without labels every document gets the classifier's even odds and is kept; an empty table gives no
    rows; other columns aren't read.
    """
    host, path = _site(docs, host, path)
    model = fit(docs, labels, key, text, label)
    scored = common.durable(evidence(docs, model, text, host, path, (key,)))
    return posterior(scored, *site_priors(scored)).withColumnRenamed("c_0", key).select(key, "host", "path", "logit", "n_path", "host_rate", "path_rate", "score", "kept")


def keep_documents(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", host: Column | None = None, path: Column | None = None) -> DataFrame:
    """The rows of ``docs`` that the classifier keeps, all their columns unchanged, whatever their names and types.

    Evidence is taken once for the site sums and again in the filtering pass, so that texts of the corpus are never
    shuffled. Null and empty texts are judged as empty ones; null hosts and paths as one site; an even score is kept;
    repeated rows are judged alike; without labels every row stays; an empty table gives no rows.
    """
    host, path = _site(docs, host, path)
    model = fit(docs, labels, key, text, label)
    priors = site_priors(evidence(docs, model, text, host, path, ()))
    columns = tuple(docs.columns)
    judged = posterior(evidence(docs, model, text, host, path, columns), *priors)
    return judged.where("kept").select(*[F.col(f"c_{i}").alias(c) for i, c in enumerate(columns)])
