"""N-gram Jaccard join with Bayesian candidate pruning.

Texts with the same set of shingles form one class, of which one representative is compared. Bands of MinHash values
propose classes; the connected components of the proposals are the groups within which classes are compared, each
class sent to its group once, or block by block in large groups. Inside a pair of blocks, arrays are compared: sizes
first, then MinHash values step by step, dropping a pair as soon as the posterior probability that its similarity
reaches the threshold falls below the tolerance; what is left is verified exactly. A task returns a count of links
and a spanning forest, never the pairs, so that results have n rows although all n² links are counted. The comparisons
remain: a component of m classes is cut into about m / 2048 blocks, each class is sent once to every block, so that
m² / 2048 rows of signatures and shingles are shuffled for it.
"""

from __future__ import annotations

import functools
import hashlib
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.llm import common
from graphdigest.operators.components import connected_components

WORDS, THRESHOLD = 5, Fraction(4, 5)
#: MinHash values: BANDS bands of ROWS values propose; STEP values are compared at a time; tolerance of the pruning.
#: A pair at the threshold shares no band with probability (1 - 0.8 ** 5) ** 32 = 3e-6.
BANDS, ROWS, STEP, TOLERANCE = 32, 5, 32, 1e-6
VALUES = BANDS * ROWS
#: Classes in a block (at least, at most), and shingles that a block holds on average at most; classes of a block that
#: are compared with the other block at one time, which bounds the pairs that a task holds.
LEAST_BLOCK, MOST_BLOCK, BLOCK_SHINGLES, SLAB = 128, 2048, 400_000, 256

_U = np.uint64


@functools.cache
def _permutations() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20)
    return rng.integers(1, 1 << 63, VALUES, dtype=np.uint64) * _U(2) + _U(1), rng.integers(0, 1 << 63, VALUES, dtype=np.uint64)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class Shingler:
    """Sorted 64-bit hashes of the different shingles of a text; a text of fewer words has one, of all its words."""

    def __init__(self, words: int = WORDS):
        self.words, self.hashes = words, common.Memo(xxhash.xxh64_intdigest, 300_000)

    def __call__(self, text: str | None) -> np.ndarray:
        found = (text or "").encode().split()
        if not found:
            return np.empty(0, np.uint64)
        h = np.fromiter(map(self.hashes.__getitem__, found), dtype=np.uint64, count=len(found))
        n = min(self.words, len(h))
        key = np.full(len(h) - n + 1, n, dtype=np.uint64)
        for i in range(n):
            key = _mix(key * _U(0x9E3779B97F4A7C15) + h[i : len(h) - n + 1 + i])
        return np.unique(key)


def minhash(shingles: np.ndarray) -> np.ndarray:
    a, b = _permutations()
    low = np.full(VALUES, np.iinfo(np.uint64).max)
    for i in range(0, len(shingles), 1024):
        low = np.minimum(low, (shingles[i : i + 1024, None] * a + b).min(axis=0))
    return (low >> _U(32)).astype(np.uint32)


def band_keys(signature: np.ndarray) -> np.ndarray:
    key = np.arange(BANDS, dtype=np.uint64)
    for i in range(ROWS):
        key = _mix(key * _U(0x9E3779B97F4A7C15) + signature[i::ROWS].astype(np.uint64))
    return key.astype(np.int64)


def _profiled(batches):
    shingle = Shingler()
    for part, texts in common.slices(batches, "t"):
        sets = [shingle(t) for t in texts]
        names = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
        bands = [band_keys(minhash(s)) if len(s) else [] for s in sets]
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array(names, pa.binary()), pa.array(map(len, sets), pa.int64()), pa.array(bands, pa.list_(pa.int64()))], names=["k", "class", "n", "bands"])


def _packed(batches):
    """Signatures and shingles of group members."""
    shingle = Shingler()
    for part, texts in common.slices(batches, "t"):
        sets = [shingle(t) for t in texts]
        yield pa.RecordBatch.from_arrays([part.column(0), *(part.column(i) for i in range(2, 6)), pa.array([minhash(s).tobytes() for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], names=["k", "component", "block", "blocks", "copies", "signature", "shingles"])


@functools.cache
def least_matches(threshold: float, tolerance: float) -> list[int]:
    """For each number of values compared, the matches below which the posterior that the similarity reaches the
    threshold (uniform prior) is under the tolerance: it is P(Binomial(n + 1, threshold) <= matches)."""
    out = []
    for n in range(VALUES + 1):
        p, total, m = (1 - threshold) ** (n + 1), 0.0, 0
        while True:
            total += p
            if total >= tolerance:
                break
            p *= (n + 1 - m) / (m + 1) * threshold / (1 - threshold)
            m += 1
        out.append(m)
    return out


def surviving_pairs(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray, after: int | None = None, threshold: Fraction = THRESHOLD) -> tuple[np.ndarray, np.ndarray]:
    """Rows of the signatures a and b that the size bound and the Bayesian test leave as candidates. after: a is the part
    of b that begins there, and only pairs of a row and a later one count."""
    num, den = threshold.numerator, threshold.denominator
    least = least_matches(float(threshold), TOLERANCE)
    fits = (den * na[:, None] >= num * nb[None, :]) & (den * nb[None, :] >= num * na[:, None])
    if after is not None:
        fits = np.triu(fits, 1 + after)
    i, j = (x.astype(np.int32) for x in np.nonzero(fits))
    matches = np.zeros(len(i), dtype=np.int32)
    for at in range(0, VALUES, STEP):
        for lo in range(0, len(i), 50_000):
            part = slice(lo, lo + 50_000)
            matches[part] += (a[i[part], at : at + STEP] == b[j[part], at : at + STEP]).sum(axis=1, dtype=np.int32)
        keep = matches >= least[min(at + STEP, VALUES)]
        i, j, matches = i[keep], j[keep], matches[keep]
    return i, j


def shared(x: list[np.ndarray], y: list[np.ndarray], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Exact sizes of the intersections of x[i] and y[j]."""
    if not len(i):
        return np.empty(0, np.int64)
    ui, pi = np.unique(i, return_inverse=True)
    uj, pj = np.unique(j, return_inverse=True)
    lx, ly = [x[k] for k in ui], [y[k] for k in uj]
    total = sum(map(len, lx)) + sum(map(len, ly))
    kinds, at = np.unique(np.concatenate([*lx, *ly]), return_inverse=True)
    by_pair = 20 * (np.array([len(s) for s in lx])[pi].sum() + np.array([len(s) for s in ly])[pj].sum())
    if by_pair < len(ui) * len(uj) * len(kinds) / 8 + total * 20:
        return np.array([np.isin(x[p], y[q], assume_unique=True, kind="sort").sum() for p, q in zip(i, j)], dtype=np.int64)
    owner = np.repeat(np.arange(len(lx) + len(ly)), [len(s) for s in (*lx, *ly)])
    order = np.argsort(at, kind="stable")
    at, owner = at[order], owner[order]
    both = np.zeros((len(ui), len(uj)), dtype=np.float64)
    for lo in range(0, len(kinds), 2048):
        cut = slice(*np.searchsorted(at, (lo, lo + 2048)))
        held = np.zeros((len(lx) + len(ly), 2048), dtype=np.float32)
        held[owner[cut], at[cut] - lo] = 1
        both += held[: len(lx)] @ held[len(lx) :].T
    return np.rint(both[pi, pj]).astype(np.int64)


def _forest(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The least row that each row is joined with."""
    root = np.arange(n)
    while True:
        low = root.copy()
        np.minimum.at(low, i, root[j])
        np.minimum.at(low, j, root[i])
        low = low[low]
        if (low == root).all():
            return root
        root = low


def _compared(rows: pd.DataFrame) -> pd.DataFrame:
    """Links (copies counted) and a root for each class of one pair of blocks that has a link in it."""
    rows = rows.sort_values(["k", "shingles"]).drop_duplicates("k").reset_index(drop=True)
    mine = np.flatnonzero(rows["block"] == rows["p"])
    other = mine if rows["p"].iloc[0] == rows["q"].iloc[0] else np.flatnonzero(rows["block"] == rows["q"])
    signatures = np.frombuffer(b"".join(rows["signature"]), dtype=np.uint32).reshape(-1, VALUES)
    sets = [np.frombuffer(s, dtype=np.uint64) for s in rows["shingles"]]
    sizes = np.array([len(s) for s in sets], dtype=np.int64)
    num, den = THRESHOLD.numerator, THRESHOLD.denominator
    copies, k = rows["copies"].to_numpy(), rows["k"].to_numpy()
    links, root = np.zeros(len(rows)), np.arange(len(rows))
    for lo in range(0, len(mine), SLAB):
        slab = mine[lo : lo + SLAB]
        i, j = surviving_pairs(signatures[slab], signatures[other], sizes[slab], sizes[other], lo if mine is other else None)
        i, j = slab[i], other[j]
        linked = (den + num) * shared(sets, sets, i, j) >= num * (sizes[i] + sizes[j])
        i, j = i[linked], j[linked]
        links += np.bincount(i, copies[j], len(rows)) + np.bincount(j, copies[i], len(rows))
        # what is joined so far goes on as one edge a row
        root = _forest(len(rows), np.r_[i, np.arange(len(rows))], np.r_[j, root])
    has = links > 0
    return pd.DataFrame({"k": k[has], "links": links[has].astype(np.int64), "root": k[root[has]]})


def link_documents(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a row of ``docs``: key, class_id, n_links, n_copies.

    n_links counts the other documents at or above the threshold, n_copies those of the same shingles; class_id is the
    least key of the documents joined by links. Texts without words (null, empty) have no link and are their own
    class; rows without a key get a null class and no link; rows that share a key are versions of one document and
    share its links; keys must be integers; an empty table gives no rows; other columns aren't read.
    """
    profiles = common.durable(docs.select(F.col(key).cast("long").alias("k"), F.col(text).alias("t")).mapInArrow(_profiled, "k long, class binary, n long, bands array<long>"))
    usable = profiles.where("k IS NOT NULL AND class IS NOT NULL")
    classes = common.durable(usable.groupBy("class").agg(F.min("k").alias("rep"), F.min_by("bands", "k").alias("bands"), F.min("n").alias("n"), F.count("*").alias("copies")))
    banded = classes.select("rep", F.explode("bands").alias("band"))
    buckets = common.durable(banded.groupBy("band").agg(F.min("rep").alias("least"), F.max("rep").alias("most")).where("least <> most").select(F.col("band").alias("b"), "least"))
    proposals = banded.join(common.sized(buckets, most=common.BROADCAST_NARROW_ROWS), F.col("band") == F.col("b")).where("rep <> least").select("rep", "least").distinct()
    member = common.durable(connected_components(proposals, "rep", "least"))
    members = common.durable(classes.join(common.sized(member, most=common.BROADCAST_NARROW_ROWS), F.col("rep") == F.col("id")).select("rep", "component", "n", "copies"))
    groups = members.groupBy("component").agg(F.count("*").alias("m"), F.sum("n").alias("s"))
    block = F.least(F.greatest(F.col("m") / 16, F.lit(LEAST_BLOCK)), F.lit(MOST_BLOCK))
    groups = common.durable(groups.select(F.col("component").alias("c"), F.greatest(F.ceil(F.col("m") / block), F.ceil(F.col("s") / BLOCK_SHINGLES)).cast("int").alias("blocks")))
    placed = members.join(common.sized(groups), F.col("component") == F.col("c")).select(F.col("rep").alias("r"), "component", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int").alias("block"), "blocks", "copies")
    texts = docs.select(F.col(key).cast("long").alias("k"), F.col(text).alias("t")).join(common.sized(common.durable(placed), most=common.BROADCAST_NARROW_ROWS), F.col("k") == F.col("r")).drop("r")
    packed = texts.mapInArrow(_packed, "k long, component long, block int, blocks int, copies long, signature binary, shingles binary")
    paired = packed.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumns({"p": F.least("block", "o"), "q": F.greatest("block", "o")})
    found = common.durable(paired.select("k", "component", "block", "copies", "signature", "shingles", "p", "q").groupBy("component", "p", "q").applyInPandas(_compared, "k long, links long, root long"))
    links = found.groupBy(F.col("k").alias("lk")).agg(F.sum("links").alias("links"))
    roots = connected_components(found, "k", "root").withColumnRenamed("id", "ck")
    linked = common.durable(links.join(roots, F.col("lk") == F.col("ck")).select("lk", "links", "component"))
    ends = classes.join(common.sized(linked), F.col("rep") == F.col("lk"), "left").select(F.col("class").alias("cl"), F.coalesce("component", "rep").alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.col("copies").alias("n_copies"))
    ends = common.durable(ends.where("n_links > 0"))
    own = F.when(F.col("k").isNotNull(), F.coalesce("class_id", "k"))
    out = profiles.select("k", "class").join(common.sized(ends), F.col("class") == F.col("cl"), "left")
    some = F.col("k").isNotNull()
    return out.select(F.col("k").alias(key), own.alias("class_id"), F.when(some, F.coalesce("n_links", F.lit(0))).otherwise(0).alias("n_links"), F.when(some, F.coalesce("n_copies", F.lit(1))).otherwise(1).alias("n_copies"))


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` without the documents that link to one with a smaller key: one of each group stays, the least key.
    Rows without a key stay; of repeated rows with one key that has links, one stays."""
    lk = common.fresh_name(docs, "lk")
    linked = common.durable(link_documents(docs.select(key, text), key, text).where("n_links > 0").select(F.col(key).alias(lk), "class_id"))
    gone = linked.where(F.col(lk) != F.col("class_id")).select(lk).distinct()
    again = linked.where(F.col(lk) == F.col("class_id")).groupBy(lk).agg(F.count("*").alias("times")).where("times > 1").select(lk)
    same = F.col(key).cast("long") == F.col(lk)
    left = docs.join(common.sized(common.durable(gone), most=common.BROADCAST_NARROW_ROWS), same, "left_anti")
    repeated = common.durable(again)
    if repeated.isEmpty():
        return left
    once = left.join(common.sized(repeated), same, "left_semi").dropDuplicates([key])
    return left.join(common.sized(repeated), same, "left_anti").unionByName(once)


#: DuckDB SQL for link_documents over documents: every pair that shares a shingle, then reachability.
ORACLE_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') w FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END s FROM words),
grams AS (SELECT doc_id, len(s) n, unnest(s) g FROM sets),
pairs AS (
  SELECT a.doc_id x, b.doc_id y FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id <> b.doc_id AND 5 * a.n >= 4 * b.n AND 5 * b.n >= 4 * a.n
  GROUP BY x, y, a.n, b.n HAVING 9 * count(*) >= 4 * (a.n + b.n)),
reach(x, y) AS (SELECT x, y FROM pairs UNION SELECT r.x, p.y FROM reach r JOIN pairs p ON r.y = p.x)
SELECT doc_id, least(doc_id, coalesce((SELECT min(y) FROM reach WHERE x = doc_id), doc_id)) class_id,
  (SELECT count(*) FROM pairs WHERE x = doc_id) n_links,
  CASE WHEN len(s) = 0 THEN 1 ELSE (SELECT count(*) FROM sets o WHERE list_sort(o.s) = list_sort(sets.s)) END n_copies
FROM sets
"""
