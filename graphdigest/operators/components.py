"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.plans.lineage import durable, sized


def _stars(edges: DataFrame, upward: bool) -> DataFrame:
    """Point neighbours at the least id seen: larger neighbours (upward) or smaller ones and the node itself."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    if upward:
        near = both
        rows = both.where("b > a")
    else:
        near = rows = both.where("b < a")
    least = durable(near.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), F.least("a", "m").alias("m")))
    moved = rows.join(sized(least), F.col("a") == F.col("u")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    if not upward:
        moved = moved.unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return durable(moved.where("a <> b").distinct())


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """id, component (the least id that it is joined with) of every id in an edge.

    Minima are aggregated before the shuffle, so a node with very many edges costs no task more than its share; a
    round is two narrow joins, its result is checkpointed, and rounds grow with the logarithm of the longest chain.
    Loops name a node; null ends are no edge; an empty table gives no rows.
    """
    given = edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a IS NOT NULL AND b IS NOT NULL")
    nodes = given.select(F.col("a").alias("id")).unionByName(given.select(F.col("b").alias("id"))).distinct()
    now, before = durable(given.where("a <> b").distinct()), None
    for _ in range(max_rounds):
        now = _stars(_stars(now, True), False)
        state = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)")).alias("h")).first()
        if state == before:
            break
        before = state
    else:
        raise RuntimeError(f"components still change after {max_rounds} rounds")
    roots = now.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
    return nodes.join(roots, F.col("id") == F.col("u"), "left").select("id", F.coalesce("m", "id").alias("component"))
