"""d-hop matching of many patterns at once, base graphs, support and informativeness.

A level of patterns is two small relations, pattern nodes and pattern edges; matches are one relation (pid, u, vid).
A refinement round is a join of the matches with the graph's edges and one aggregation: the pattern edges that a
vertex satisfies are OR-ed into a bit set, which is a partial aggregate, so a hub with very many edges sends one row a
task, and the vertex stays if the bit set is complete.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphdigest.functions.patterns import SEMANTICS, Pattern
from graphdigest.plans.lineage import durable, sized
from graphdigest.sources.graphs import KG


@dataclass
class PatternSet:
    """Patterns by number, and as relations nodes(pid, u, label) and edges(pid, eid, su, elabel, du)."""

    patterns: dict[int, Pattern]
    nodes: DataFrame
    edges: DataFrame

    @staticmethod
    def of(spark: SparkSession, patterns: Sequence[Pattern] | dict[int, Pattern]) -> "PatternSet":
        named = patterns if isinstance(patterns, dict) else dict(enumerate(patterns))
        nodes = [(pid, u, label) for pid, p in named.items() for u, label in enumerate(p.nodes)]
        edges = [(pid, i, a, e, b) for pid, p in named.items() for i, (a, e, b) in enumerate(p.edges)]
        if max((len(p.edges) for p in named.values()), default=0) > 62:
            raise ValueError("patterns have at most 62 edges")
        return PatternSet(named, spark.createDataFrame(nodes, "pid int, u int, label string"), spark.createDataFrame(edges, "pid int, eid int, su int, elabel string, du int"))


def label_match(kg: KG, ps: PatternSet, label_map: DataFrame | None = None) -> DataFrame:
    """(pid, u, vid): vertices with the node's label, or with one that label_map(label, accepted) accepts for it."""
    nodes = ps.nodes
    if label_map is not None:
        nodes = nodes.join(sized(label_map), "label").select("pid", "u", F.col("accepted").alias("label")).distinct()
    return kg.vertices.join(F.broadcast(nodes), "label").select("pid", "u", "vid")


def _refine(kg: KG, ps: PatternSet, rel: DataFrame, forward: bool, asked: DataFrame | None = None, edges: DataFrame | None = None, workers=None) -> DataFrame:
    """Rows of rel whose pattern edges on one side (outgoing if forward) all have a counterpart ending in rel. Only rows
    in ``asked`` are tested, if given; ``edges`` (pid, src, elabel, dst) are the graph of each pattern, if given; ``workers`` deal the join."""
    mine, other, near, far = ("su", "du", "src", "dst") if forward else ("du", "su", "dst", "src")
    pe = ps.edges.select(F.col("pid").alias("p"), "eid", "elabel", F.col(mine).alias("mine"), F.col(other).alias("other"))
    ends = rel.join(F.broadcast(pe), (F.col("pid") == F.col("p")) & (F.col("u") == F.col("other"))).select("pid", "mine", F.expr("shiftleft(1L, eid)").alias("bit"), "elabel", F.col("vid").alias("end"))
    labels = sorted({e for p in ps.patterns.values() for _, e, _ in p.edges})
    own = [F.col("pid").alias("g")] if edges is not None else []
    graph = (kg.edges if edges is None else edges).where(F.col("elabel").isin(labels)).select(*own, F.col("elabel").alias("el"), F.col(near).alias("at"), F.col(far).alias("to"))
    there = (F.col("end") == F.col("to")) & (F.col("elabel") == F.col("el"))
    if workers is not None:
        ends, graph, same = workers(ends, graph)
        met = workers.counted(ends.join(graph, reduce(lambda a, b: a & b, same, there)))
    else:
        met = ends.join(graph, there & (F.col("pid") == F.col("g")) if own else there)
    reached = met.groupBy("pid", "mine", "at").agg(F.bit_or("bit").alias("have"))
    need = ps.edges.groupBy("pid", F.col(mine).alias("u")).agg(F.bit_or(F.expr("shiftleft(1L, eid)")).alias("need"))
    asked = (rel if asked is None else asked).join(F.broadcast(need.withColumnsRenamed({"pid": "p", "u": "n"})), (F.col("pid") == F.col("p")) & (F.col("u") == F.col("n")), "left").select("pid", "u", "vid", "need")
    have = reached.withColumnsRenamed({"pid": "p", "mine": "n"})
    joined = asked.join(have, (F.col("pid") == F.col("p")) & (F.col("u") == F.col("n")) & (F.col("vid") == F.col("at")), "left")
    return joined.where(F.col("need").isNull() | (F.col("have").bitwiseAND(F.col("need")) == F.col("need"))).select("pid", "u", "vid")


def hop_levels(kg: KG, ps: PatternSet, d: int, label_map: DataFrame | None = None) -> DataFrame:
    """(pid, u, vid, up, down) of every label match: the deepest level of the parent-side and the child-side relation
    that it reaches, at most d. The relations are nested, so these two numbers keep all levels."""
    start = label_match(kg, ps, label_map)
    out = start.withColumns({"up": F.lit(0), "down": F.lit(0)})
    for side, forward in (("up", False), ("down", True)):
        rel, level = start, []
        for i in range(1, d + 1):
            rel = durable(_refine(kg, ps, rel, forward))
            level.append(rel.withColumn("i", F.lit(i)))
        if level:
            tall = level[0]
            for x in level[1:]:
                tall = tall.unionByName(x)
            best = tall.groupBy(F.col("pid").alias("p"), F.col("u").alias("n"), F.col("vid").alias("w")).agg(F.max("i").alias("best"))
            out = out.join(best, (F.col("pid") == F.col("p")) & (F.col("u") == F.col("n")) & (F.col("vid") == F.col("w")), "left").withColumn(side, F.coalesce("best", F.lit(0))).drop("p", "n", "w", "best")
    return out


def hop_match(kg: KG, ps: PatternSet, d: int, semantics: str = "independent", seed: DataFrame | None = None, label_map: DataFrame | None = None, edges: DataFrame | None = None, max_rounds: int = 50, cut: bool = True) -> DataFrame:
    """(pid, u, vid) of the d-hop match.

    independent: child side and parent side, each d rounds from the label match, intersected (the definition);
    sequential: d child rounds, then d parent rounds over what is left; coupled: both sides in each of d rounds;
    fixpoint: coupled until nothing changes. ``seed`` restricts the start to given rows, a superset of the answer.
    """
    if semantics not in SEMANTICS:
        raise ValueError(f"semantics is one of {SEMANTICS}")
    start = label_match(kg, ps, label_map) if seed is None else seed.select("pid", "u", "vid")
    keep = durable if cut else (lambda x: x)
    if semantics in ("independent", "sequential"):
        rel = start
        for i in range(d):
            rel = _refine(kg, ps, rel, True, edges=edges)
            rel = keep(rel) if i + 1 < d or semantics == "sequential" else rel
        other = start if semantics == "independent" else rel
        for i in range(d):
            other = _refine(kg, ps, other, False, edges=edges)
            other = keep(other) if i + 1 < d else other
        if semantics == "sequential":
            return other
        return rel.intersect(other) if d else start
    rel, before = start, None
    for i in range(max_rounds if semantics == "fixpoint" else d):
        rel = keep(_refine(kg, ps, rel, True, edges=edges).intersect(_refine(kg, ps, rel, False, edges=edges)))
        if semantics == "fixpoint":
            now = rel.count()
            if now == before:
                return rel
            before = now
    if semantics == "fixpoint":
        raise RuntimeError(f"matches still change after {max_rounds} rounds")
    return rel


def verify_patterns(ps: PatternSet, matches: DataFrame) -> DataFrame:
    """(pid, is_digest): every node of the pattern has a match."""
    have = matches.groupBy("pid").agg(F.countDistinct("u").alias("have"))
    need = ps.nodes.groupBy("pid").agg(F.count("*").alias("need"))
    return need.join(have, "pid", "left").select("pid", (F.coalesce("have", F.lit(0)) == F.col("need")).alias("is_digest"))


def base_nodes(matches: DataFrame) -> DataFrame:
    return matches.select("pid", "vid").distinct()


def base_edges(kg: KG, ps: PatternSet, matches: DataFrame) -> DataFrame:
    """(pid, src, elabel, dst): graph edges that a pattern edge stands for, between members of its ends."""
    pe = F.broadcast(ps.edges.select(F.col("pid").alias("p"), "su", F.col("elabel").alias("el"), "du"))
    tails = matches.join(pe, (F.col("pid") == F.col("p")) & (F.col("u") == F.col("su"))).select("pid", "el", "du", F.col("vid").alias("tail"))
    spanned = tails.join(kg.edges.select("src", "elabel", "dst"), (F.col("tail") == F.col("src")) & (F.col("el") == F.col("elabel"))).select("pid", "du", "src", "elabel", "dst")
    heads = matches.select(F.col("pid").alias("p"), F.col("u").alias("hn"), F.col("vid").alias("head"))
    return spanned.join(heads, (F.col("pid") == F.col("p")) & (F.col("du") == F.col("hn")) & (F.col("dst") == F.col("head")), "left_semi").select("pid", "src", "elabel", "dst").distinct()


def base_graph(kg: KG, ps: PatternSet, matches: DataFrame) -> tuple[DataFrame, DataFrame]:
    return base_nodes(matches), base_edges(kg, ps, matches)


def measure(kg: KG, ps: PatternSet, matches: DataFrame, b_p: int) -> DataFrame:
    """pid, n_nodes, n_edges (of the pattern), base_n, base_e, base_size, supp, info of the patterns that are digests."""
    nodes, edges = base_graph(kg, ps, matches)
    count = F.count("*")
    if kg.weighted:  # a row of a graph of classes stands for n
        nodes = nodes.join(kg.vertices.select(F.col("vid").alias("w"), "n"), F.col("vid") == F.col("w"))
        edges = edges.join(kg.edges.select(F.col("src").alias("s1"), F.col("elabel").alias("e1"), F.col("dst").alias("d1"), "n"), (F.col("src") == F.col("s1")) & (F.col("elabel") == F.col("e1")) & (F.col("dst") == F.col("d1")))
        count = F.sum("n")
    n = nodes.groupBy("pid").agg(count.alias("base_n"))
    e = edges.groupBy(F.col("pid").alias("p")).agg(count.alias("base_e"))
    ok = verify_patterns(ps, matches).where("is_digest").select(F.col("pid").alias("q"))
    shape = kg.spark.createDataFrame([(pid, len(p.nodes), len(p.edges)) for pid, p in ps.patterns.items()], "s int, n_nodes int, n_edges int")
    out = n.join(ok, F.col("pid") == F.col("q"), "left_semi").join(e, F.col("pid") == F.col("p"), "left").join(F.broadcast(shape), F.col("pid") == F.col("s"))
    size = F.col("base_n") + F.coalesce("base_e", F.lit(0))
    out = out.select("pid", "n_nodes", "n_edges", "base_n", F.coalesce("base_e", F.lit(0)).alias("base_e"), size.alias("base_size"))
    return out.withColumn("supp", F.col("base_size") / F.lit(float(kg.size))).withColumn("info", (F.col("n_nodes") + F.col("n_edges")) / F.lit(float(b_p)) * F.col("supp"))
