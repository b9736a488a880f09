"""Distances between digests and the quality of sets of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Vertices of one bitmap bucket.
BUCKET = 32768


def _covering_sets(base_nodes: DataFrame, weights: DataFrame | None) -> tuple[DataFrame, DataFrame]:
    """(pids, w): how many vertices exactly these patterns cover; (pid, total) of each pattern."""
    rows = base_nodes.select("pid", "vid").distinct()
    if weights is not None:
        rows = rows.join(weights, "vid")
    w = F.first("w") if weights is not None else F.lit(1.0)
    sets = rows.groupBy("vid").agg(F.sort_array(F.collect_set("pid")).alias("pids"), w.alias("w")).groupBy("pids").agg(F.sum("w").alias("w"))
    return sets, sets.select(F.explode("pids").alias("pid"), "w").groupBy("pid").agg(F.sum("w").alias("total"))


def new_distance(base_nodes: DataFrame, fresh: list[int], weights: DataFrame | None = None) -> DataFrame:
    """(a, b, diff) of every pair a < b with a new pattern: each set of patterns is paired with its new ones only."""
    sets, total = _covering_sets(base_nodes, weights)
    new = F.array(*[F.lit(p) for p in fresh])
    met = sets.select("w", "pids", F.explode(F.array_intersect("pids", new)).alias("x")).select("w", "x", F.explode("pids").alias("y")).where("x <> y")
    inter = met.groupBy("x", "y").agg(F.sum("w").alias("inter"))
    a, b = (total.select(F.col("pid").alias(p), F.col("total").alias(t)) for p, t in (("p", "tp"), ("q", "tq")))
    pairs = a.where(F.col("p").isin(fresh)).join(b, F.col("p") != F.col("q")).where(~F.col("q").isin(fresh) | (F.col("p") < F.col("q")))
    out = pairs.join(inter, (F.col("p") == F.col("x")) & (F.col("q") == F.col("y")), "left").withColumn("inter", F.coalesce("inter", F.lit(0.0)))
    return out.select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"), (1 - F.col("inter") / (F.col("tp") + F.col("tq") - F.col("inter"))).alias("diff"))


def digest_distance(base_nodes: DataFrame, mode: str = "exact", weights: DataFrame | None = None) -> DataFrame:
    """(a, b, inter, uni, diff) of every pair a < b of patterns: the Jaccard distance of the vertices they cover.

    exact: vertices covered by the same set of patterns are counted once for all of them, so pairs are formed from the
    different sets, of which there are few, never from vertices; bitmap: vertex buckets as bitmaps, AND-ed by pair;
    theta: sketches, approximate. weights(vid, w) sums weights instead of counting (exact only).
    """
    if mode == "exact":
        sets, total = _covering_sets(base_nodes, weights)
        pairs = sets.select("w", "pids", F.posexplode("pids").alias("i", "a")).select("w", "a", F.explode(F.slice("pids", F.col("i") + 2, F.size("pids"))).alias("b"))
        inter = pairs.groupBy("a", "b").agg(F.sum("w").alias("inter"))
    elif mode == "bitmap":
        bits = base_nodes.groupBy("pid", F.bitmap_bucket_number("vid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("vid")).alias("bits"))
        total = bits.groupBy("pid").agg(F.sum(F.bitmap_count("bits")).cast("double").alias("total"))
        owners = bits.groupBy("bucket").agg(F.sort_array(F.collect_set("pid")).alias("pids"))
        pairs = owners.select("bucket", "pids", F.posexplode("pids").alias("i", "a")).select("bucket", "a", F.explode(F.slice("pids", F.col("i") + 2, F.size("pids"))).alias("b"))
        both = pairs.select("bucket", "a", "b", F.explode(F.array("a", "b")).alias("pid")).join(bits, ["bucket", "pid"])
        inter = both.groupBy("bucket", "a", "b").agg(F.bitmap_count(F.bitmap_and_agg("bits")).alias("n")).groupBy("a", "b").agg(F.sum("n").cast("double").alias("inter"))
    elif mode == "theta":
        sketches = base_nodes.groupBy("pid").agg(F.expr("theta_sketch_agg(vid)").alias("s"))
        total = sketches.select("pid", F.expr("theta_sketch_estimate(s)").cast("double").alias("total"))
        other = sketches.select(F.col("pid").alias("b"), F.col("s").alias("t"))
        inter = sketches.select(F.col("pid").alias("a"), "s").join(other, F.col("a") < F.col("b")).select("a", "b", F.expr("theta_sketch_estimate(theta_intersection(s, t))").cast("double").alias("inter"))
    else:
        raise ValueError("mode is exact, bitmap or theta")
    each = total.select("pid", "total")
    every = each.select(F.col("pid").alias("a"), F.col("total").alias("ta")).join(each.select(F.col("pid").alias("b"), F.col("total").alias("tb")), F.col("a") < F.col("b"))
    out = every.join(inter.withColumnsRenamed({"a": "x", "b": "y"}), (F.col("a") == F.col("x")) & (F.col("b") == F.col("y")), "left").withColumn("inter", F.coalesce("inter", F.lit(0.0)))
    return out.select("a", "b", "inter", (F.col("ta") + F.col("tb") - F.col("inter")).alias("uni")).withColumn("diff", 1 - F.col("inter") / F.col("uni"))


def pair_quality(digests: DataFrame, distances: DataFrame, alpha: float) -> DataFrame:
    """(a, b, diff, fprime) of every pair."""
    one = digests.select(F.col("pid").alias("p"), "info")
    out = distances.join(one.withColumnsRenamed({"p": "x", "info": "ia"}), F.col("a") == F.col("x")).join(one.withColumnsRenamed({"p": "y", "info": "ib"}), F.col("b") == F.col("y"))
    return out.select("a", "b", "diff", ((1 - alpha) * (F.col("ia") + F.col("ib")) + alpha * F.col("diff")).alias("fprime"))


def set_quality(digests: DataFrame, distances: DataFrame, members: DataFrame, alpha: float) -> DataFrame:
    """(sid, card, quality) of each set of members(sid, pid); the diversity of a single digest is 0."""
    one = members.join(digests.select("pid", "info"), "pid").groupBy("sid").agg(F.count("*").alias("card"), F.sum("info").alias("info"))
    a = members.select(F.col("sid").alias("s1"), F.col("pid").alias("m1"))
    b = members.select(F.col("sid").alias("s2"), F.col("pid").alias("m2"))
    two = a.join(b, (F.col("s1") == F.col("s2")) & (F.col("m1") < F.col("m2"))).join(distances, (F.col("m1") == F.col("a")) & (F.col("m2") == F.col("b"))).groupBy("s1").agg(F.sum("diff").alias("spread"))
    spread = F.when(F.col("card") > 1, F.coalesce("spread", F.lit(0.0)) / (F.col("card") - 1)).otherwise(0.0)
    return one.join(two, F.col("sid") == F.col("s1"), "left").select("sid", "card", ((1 - alpha) * F.col("info") + alpha * spread).alias("quality"))
