"""Ambiguous keywords: the entity types that share a word, and digests that tell them apart."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphdigest.plans.diversify import Scores, pick_diverse
from graphdigest.plans.lattice import Digest, Mined, mine_digests
from graphdigest.plans.summarize import score
from graphdigest.sources.graphs import KG, TURNS, load, vid


def tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(vid, type, token) of the words in parts' names and types, nations, regions, customers' segments, benchmark
    items, documents and turns of conversations."""
    parts = []
    for name, kind, key, column in (("part", "Part", "p_partkey", "p_name"), ("part", "Part", "p_partkey", "p_type"), ("nation", "Nation", "n_nationkey", "n_name"), ("region", "Region", "r_regionkey", "r_name"), ("customer", "Customer", "c_custkey", "c_mktsegment"), ("benchmark", "BenchItem", "item_id", "text"), ("documents", "Document", "doc_id", "text"), ("conversations", "Turn", "key", "text")):
        rows = load(spark, sf_dir, name)
        if name == "conversations":
            rows = rows.withColumn("key", F.col("conv_id") * TURNS + F.col("turn"))
        words = F.explode(F.array_distinct(F.split(F.lower(F.col(column)), r"[^\p{L}\p{N}]+")))
        parts.append(rows.select(vid(kind, F.col(key)).alias("vid"), F.lit(kind).alias("type"), words.alias("token")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.where("token <> ''")


def keyword_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(token, n_types, n_entities) of words in two or more entity types."""
    each = tokens(spark, sf_dir).distinct().groupBy("token", "type").agg(F.count("*").alias("n"))
    return each.groupBy("token").agg(F.count("*").alias("n_types"), F.sum("n").alias("n_entities")).where("n_types > 1")


@dataclass
class Suggestion:
    digest: Digest
    types: set[str]


def suggest(kg: KG, entities: DataFrame, k: int, d: int = 1, b_p: int = 6, alpha: float = 0.9, **options) -> list[Suggestion]:
    """The top-k diverse digests whose base graph holds one of the entities (vid), with the labels of those it holds."""
    mined = mine_digests(kg, d, b_p, must_cover=entities, **options)
    if not mined.digests:
        return []
    chosen = pick_diverse(score(mined, alpha), k)
    held = mined.covered().where(F.col("pid").isin(chosen)).join(entities.select(F.col("vid").alias("w")).distinct(), F.col("vid") == F.col("w")).join(kg.vertices.select(F.col("vid").alias("x"), "label"), F.col("vid") == F.col("x"))
    types: dict[int, set[str]] = {}
    for r in held.select("pid", "label").distinct().collect():
        types.setdefault(r["pid"], set()).add(r["label"])
    return [Suggestion(mined.digests[p], types.get(p, set())) for p in chosen]


def suggest_many(kg: KG, entities: DataFrame, k: int, d: int = 1, b_p: int = 6, alpha: float = 0.9, **options) -> dict[str, list[Suggestion]]:
    """What suggest gives for each token of entities (token, vid). Digests and their distances don't depend on the
    token, so they are mined once; each token chooses from those whose base graph holds one of its entities."""
    mined = mine_digests(kg, d, b_p, **options)
    if not mined.digests:
        return {}
    asked = entities.select("token", F.col("vid").alias("w")).join(kg.vertices.select(F.col("vid").alias("x"), "label"), F.col("w") == F.col("x"))
    if mined.local is not None:
        held = _held_classes(mined, asked)
    else:
        rows = mined.covered().join(asked, F.col("vid") == F.col("w")).select("token", "pid", "label").distinct()
        held = {}
        for r in rows.collect():  # one row a token, digest and label
            held.setdefault(r["token"], {}).setdefault(r["pid"], set()).add(r["label"])
    scores = score(mined, alpha)
    out = {}
    for token, types in held.items():
        chosen = pick_diverse(Scores({p: scores.info[p] for p in types}, scores.diff, alpha), k)
        out[token] = [Suggestion(mined.digests[p], types[p]) for p in chosen]
    return out


def _held_classes(mined: Mined, asked: DataFrame) -> dict[str, dict[int, set[str]]]:
    """For each token the digests that cover one of its entities, with the labels of those, from the classes of vertices
    on the driver; a class's vertices have one label."""
    members = mined.graph.members.select(F.col("vid").alias("m"), "cls")
    rows = asked.join(members, F.col("w") == F.col("m")).groupBy("token").agg(F.collect_set(F.struct("cls", "label")).alias("held"))
    pids = sorted(mined.digests)
    masks = np.array([mined.masks[p] for p in pids])
    out: dict[str, dict[int, set[str]]] = {}
    for r in rows.toLocalIterator():
        at = np.searchsorted(mined.local.vids, [x["cls"] for x in r["held"]])
        labels = np.array([x["label"] for x in r["held"]])
        for label in sorted(set(labels)):
            for i in np.flatnonzero(masks[:, at[labels == label]].any(axis=1)):
                out.setdefault(r["token"], {}).setdefault(pids[i], set()).add(str(label))
    return out


def digests_to_cover(types: set[str], ranked: list[Suggestion]) -> int | None:
    """How many of the ranked digests it takes to see every type; null if they don't."""
    left = set(types)
    for i, s in enumerate(ranked, 1):
        left -= s.types
        if not left:
            return i
    return None
