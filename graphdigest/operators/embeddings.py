"""Exact pattern search: all label-preserving injective embeddings, by joins in order of selectivity."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.functions.patterns import Pattern
from graphdigest.operators.graphstats import labelled_edges
from graphdigest.sources.graphs import KG


def edge_counts(kg: KG, query: Pattern) -> dict[tuple[int, str, int], int]:
    """Graph edges that each query edge could map to; one aggregation."""
    wanted = {(query.nodes[a], e, query.nodes[b]) for a, e, b in query.edges}
    rows = labelled_edges(kg).where(F.col("elabel").isin([e for _, e, _ in wanted])).groupBy("src_label", "elabel", "dst_label").agg(F.count("*").alias("n")).collect()
    n = {(r["src_label"], r["elabel"], r["dst_label"]): r["n"] for r in rows}
    return {(a, e, b): n.get((query.nodes[a], e, query.nodes[b]), 0) for a, e, b in query.edges}


def join_order(query: Pattern, counts: dict) -> list[tuple[int, str, int]]:
    """Rarest edge first; then always an edge that touches what is bound, closing edges before new nodes."""
    left, bound, out = set(query.edges), set(), []
    while left:
        ready = [x for x in left if not bound or {x[0], x[2]} & bound]
        best = min(ready, key=lambda x: (bool(bound) and not {x[0], x[2]} <= bound, counts.get(x, 0), x))
        out.append(best)
        bound |= {best[0], best[2]}
        left.remove(best)
    return out


def candidate_edges(kg: KG, query: Pattern) -> DataFrame:
    """src, elabel, dst, eid: the edges of the graph that have a query edge's labels, tagged with its number."""
    spec = kg.spark.createDataFrame([(i, query.nodes[a], e, query.nodes[b]) for i, (a, e, b) in enumerate(query.edges)], "eid int, sl string, el string, dl string")
    rows = labelled_edges(kg)
    return rows.join(F.broadcast(spec), (F.col("src_label") == F.col("sl")) & (F.col("elabel") == F.col("el")) & (F.col("dst_label") == F.col("dl"))).select("eid", "src", "elabel", "dst")


def find_embeddings(kg: KG, query: Pattern, counts: dict | None = None, limit: int | None = None) -> DataFrame:
    """m_0, m_1, ...: the vertex of each query node, one row an embedding (not induced, injective)."""
    if not query.edges:
        return kg.vertices.where(F.col("label") == query.nodes[0]).select(F.col("vid").alias("m_0"))
    order = join_order(query, edge_counts(kg, query) if counts is None else counts)
    number = {x: i for i, x in enumerate(query.edges)}
    edges = candidate_edges(kg, query)
    part = lambda x, i: edges.where(F.col("eid") == number[x]).select(F.col("src").alias(f"s{i}"), F.col("dst").alias(f"t{i}"))
    a, _, b = order[0]
    rows = part(order[0], 0)
    rows = rows.where("s0 <> t0").select(F.col("s0").alias(f"m_{a}"), F.col("t0").alias(f"m_{b}")) if a != b else rows.where("s0 = t0").select(F.col("s0").alias(f"m_{a}"))
    for i, x in enumerate(order[1:], 1):
        a, _, b = x
        on = [F.col(f"m_{u}") == F.col(f"{side}{i}") for u, side in ((a, "s"), (b, "t")) if f"m_{u}" in rows.columns]
        bound = set(rows.columns)
        rows = rows.join(part(x, i), reduce(lambda p, q: p & q, on))
        for u, side in ((a, "s"), (b, "t")):
            name = f"m_{u}"
            if name not in bound:
                same = [c for c in bound if query.nodes[int(c[2:])] == query.nodes[u]]  # only equal labels can collide
                rows = reduce(lambda r, c: r.where(F.col(c) != F.col(f"{side}{i}")), same, rows.withColumn(name, F.col(f"{side}{i}")))
        rows = rows.drop(f"s{i}", f"t{i}")
    out = rows.select(*[f"m_{u}" for u in range(len(query.nodes))])
    return out if limit is None else out.limit(limit)


def answer_nodes(embeddings: DataFrame) -> DataFrame:
    """(u, vid): different images of each query node."""
    return embeddings.select(F.posexplode(F.array(*embeddings.columns)).alias("u", "vid")).distinct()


def answer_edges(embeddings: DataFrame, query: Pattern) -> DataFrame:
    """(src, elabel, dst): different images of query edges."""
    spans = F.array(*[F.struct(F.col(f"m_{a}").alias("src"), F.lit(e).alias("elabel"), F.col(f"m_{b}").alias("dst")) for a, e, b in query.edges])
    return embeddings.select(F.inline(spans)).distinct()


def answer_items(embeddings: DataFrame, query: Pattern) -> DataFrame:
    """(item): matched nodes and edges as keys, the set over which accuracy is taken."""
    nodes = answer_nodes(embeddings).select(F.col("vid").cast("string").alias("item"))
    edges = answer_edges(embeddings, query).select(F.concat_ws(">", F.col("src").cast("string"), "elabel", F.col("dst").cast("string")).alias("item"))
    return nodes.unionByName(edges).distinct()


def answer_accuracy(found: DataFrame, exact: DataFrame) -> DataFrame:
    """(n_found, n_exact, n_both, accuracy): Jaccard of two item sets; 1 if both are empty."""
    a, b = found.select("item", F.lit(1).alias("f")), exact.select(F.col("item").alias("item2"), F.lit(1).alias("g"))
    both = a.join(b, F.col("item") == F.col("item2"), "full")
    out = both.agg(F.count("f").alias("n_found"), F.count("g").alias("n_exact"), F.count(F.when(F.col("f").isNotNull() & F.col("g").isNotNull(), 1)).alias("n_both"), F.count("*").alias("n"))
    return out.select("n_found", "n_exact", "n_both", F.when(F.col("n") == 0, 1.0).otherwise(F.col("n_both") / F.col("n")).alias("accuracy"))
