"""Statistics and sub-graphs of a knowledge graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.plans.lineage import durable
from graphdigest.sources.graphs import KG


def labelled_edges(kg: KG) -> DataFrame:
    """src_label, elabel, dst_label, src, dst."""
    if kg.labelled is not None:
        return kg.labelled
    a = kg.vertices.select(F.col("vid").alias("va"), F.col("label").alias("src_label"))
    b = kg.vertices.select(F.col("vid").alias("vb"), F.col("label").alias("dst_label"))
    own = ["n"] if kg.weighted else []
    return kg.edges.join(a, F.col("src") == F.col("va")).join(b, F.col("dst") == F.col("vb")).select("src_label", "elabel", "dst_label", "src", "dst", *own)


def keep_labelled(kg: KG) -> KG:
    """The graph with its labelled edges kept, each partition ordered by labels: many searches then read only batches
    that have their labels instead of joining all edges with all vertices."""
    kg.labelled = labelled_edges(kg).sortWithinPartitions("elabel", "src_label", "dst_label").persist()
    return kg


def signature(kg: KG) -> DataFrame:
    """The inferred schema: how many edges join two labels."""
    return labelled_edges(kg).groupBy("src_label", "elabel", "dst_label").agg(_many(kg).alias("n"))


def _many(kg: KG):
    return F.sum("n") if kg.weighted else F.count("*")


def label_counts(kg: KG) -> DataFrame:
    return kg.vertices.groupBy("label").agg(_many(kg).alias("n"))


def degrees(kg: KG) -> DataFrame:
    """(vid, din, dout), zeros for isolated vertices; one aggregation over edge ends, before any join."""
    ends = kg.edges.select(F.col("src").alias("v"), F.lit(1).alias("o"), F.lit(0).alias("i")).unionByName(kg.edges.select(F.col("dst").alias("v"), F.lit(0).alias("o"), F.lit(1).alias("i")))
    each = ends.groupBy("v").agg(F.sum("i").alias("din"), F.sum("o").alias("dout"))
    return kg.vertices.join(each, F.col("vid") == F.col("v"), "left").select("vid", F.coalesce("din", F.lit(0)).alias("din"), F.coalesce("dout", F.lit(0)).alias("dout"))


def degree_histogram(kg: KG) -> DataFrame:
    return degrees(kg).groupBy((F.col("din") + F.col("dout")).alias("degree")).agg(F.count("*").alias("n"))


def drop_frequent_labels(kg: KG, frac: float) -> KG:
    """Without the vertices of the floor(frac * labels) most frequent labels (ties by name), and their edges."""
    if frac <= 0:
        return kg
    counts = label_counts(kg)
    n = int(frac * counts.count())
    if n <= 0:
        return kg
    gone = [r["label"] for r in counts.orderBy(F.desc("n"), "label").limit(n).collect()]
    kept = kg.vertices.where(~F.col("label").isin(gone))
    return induced_by_nodes(kg, kept.select("vid"))


def induced_by_nodes(kg: KG, vids: DataFrame) -> KG:
    """The vertices given (vid) and every edge between two of them."""
    v = vids.select(F.col("vid").alias("k")).distinct()
    edges = kg.edges.join(v, F.col("src") == F.col("k"), "left_semi").join(v, F.col("dst") == F.col("k"), "left_semi")
    return KG(kg.vertices.join(v, F.col("vid") == F.col("k"), "left_semi"), edges)


def induced_by_edges(kg: KG, edges: DataFrame) -> KG:
    """The edges given (src, elabel, dst) that are in the graph, and their ends."""
    kept = kg.edges.join(edges.select(F.col("src").alias("a"), F.col("elabel").alias("l"), F.col("dst").alias("b")), (F.col("src") == F.col("a")) & (F.col("elabel") == F.col("l")) & (F.col("dst") == F.col("b")), "left_semi")
    ends = kept.select(F.col("src").alias("k")).unionByName(kept.select(F.col("dst").alias("k"))).distinct()
    return KG(kg.vertices.join(ends, F.col("vid") == F.col("k"), "left_semi"), kept)


def khop(kg: KG, seeds: DataFrame, d: int, direction: str = "both") -> DataFrame:
    """(vid, hops) of vertices at most d edges from a seed (vid); direction is out, in or both."""
    steps = []
    if direction in ("out", "both"):
        steps.append(kg.edges.select(F.col("src").alias("f"), F.col("dst").alias("t")))
    if direction in ("in", "both"):
        steps.append(kg.edges.select(F.col("dst").alias("f"), F.col("src").alias("t")))
    move = steps[0] if len(steps) == 1 else steps[0].unionByName(steps[1])
    seen = front = seeds.select("vid").distinct().withColumn("hops", F.lit(0))
    for i in range(1, d + 1):
        reached = front.join(move, F.col("vid") == F.col("f")).select(F.col("t").alias("vid")).distinct()
        front = durable(reached.join(seen, "vid", "left_anti").withColumn("hops", F.lit(i)))
        seen = seen.unionByName(front)
    return seen


def path_labels(kg: KG, length: int) -> DataFrame:
    """(path, n): label sequences of all paths of up to so many edges, and how many paths have them."""
    hop = labelled_edges(kg)
    now = hop.select(F.concat_ws("/", "src_label", "elabel", "dst_label").alias("path"), F.col("dst").alias("end"), F.lit(1).cast("long").alias("m")).groupBy("path", "end").agg(F.sum("m").alias("m"))
    out = now
    for _ in range(1, length):
        step = hop.select(F.col("src").alias("s"), F.concat_ws("/", "elabel", "dst_label").alias("more"), F.col("dst").alias("to"))
        now = now.join(step, F.col("end") == F.col("s")).groupBy(F.concat_ws("/", "path", "more").alias("path"), F.col("to").alias("end")).agg(F.sum("m").alias("m"))
        out = out.unionByName(now)
    return out.groupBy("path").agg(F.sum("m").alias("n"))


def triangles(kg: KG, e1: str, e2: str, e3: str) -> DataFrame:
    """(x, y, z) with x -e1-> y, x -e2-> z, z -e3-> y."""
    a = kg.edges.where(F.col("elabel") == e1).select(F.col("src").alias("x"), F.col("dst").alias("y"))
    b = kg.edges.where(F.col("elabel") == e2).select(F.col("src").alias("x2"), F.col("dst").alias("z"))
    c = kg.edges.where(F.col("elabel") == e3).select(F.col("src").alias("z2"), F.col("dst").alias("y2"))
    return a.join(b, F.col("x") == F.col("x2")).join(c, (F.col("z") == F.col("z2")) & (F.col("y") == F.col("y2"))).select("x", "y", "z")


def core_numbers(kg: KG, k: int, max_rounds: int = 100) -> DataFrame:
    """(vid) of the k-core of the graph taken as undirected and simple: vertices of lower degree go until none do."""
    both = kg.edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    both = durable(both.unionByName(both.select(F.col("b").alias("a"), F.col("a").alias("b"))))
    before = None
    for _ in range(max_rounds):
        alive = durable(both.groupBy(F.col("a").alias("vid")).agg(F.count("*").alias("n")).where(F.col("n") >= k).select("vid"))
        n = alive.count()
        if n == before:
            return alive
        before = n
        both = both.join(alive.withColumnRenamed("vid", "k"), F.col("a") == F.col("k"), "left_semi").join(alive.withColumnRenamed("vid", "k"), F.col("b") == F.col("k"), "left_semi")
    raise RuntimeError("the core still changes")


