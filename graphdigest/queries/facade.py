"""The graph and its digests as SQL views."""

from __future__ import annotations

from pyspark.sql import SparkSession

from graphdigest.plans import lattice, search, summarize
from graphdigest.plans.lattice import Mined
from graphdigest.queries import sql
from graphdigest.queries.graph import VIEW_PATTERNS, _measured_sql, commerce
from graphdigest.sources.graphs import KG

QUERIES, ORACLE = {}, {}


def register_views(spark: SparkSession, kg: KG, mined: Mined, d: int = 1, prefix: str = "") -> None:
    """Temporary views kg_vertices, kg_edges, digests, digest_nodes(pid, u, label), digest_edges(pid, eid, su, elabel,
    du), digest_base(pid, vid) and digest_match(pid, src, elabel, dst), under a prefix if one is given."""
    kg.vertices.createOrReplaceTempView(f"{prefix}kg_vertices")
    kg.edges.createOrReplaceTempView(f"{prefix}kg_edges")
    lattice.digest_frame(kg, mined).createOrReplaceTempView(f"{prefix}digests")
    nodes = [(pid, u, x) for pid, g in mined.digests.items() for u, x in enumerate(g.pattern.nodes)]
    edges = [(pid, i, a, e, b) for pid, g in mined.digests.items() for i, (a, e, b) in enumerate(g.pattern.edges)]
    spark.createDataFrame(nodes, "pid int, u int, label string").createOrReplaceTempView(f"{prefix}digest_nodes")
    spark.createDataFrame(edges, "pid int, eid int, su int, elabel string, du int").createOrReplaceTempView(f"{prefix}digest_edges")
    views = search.materialize(kg, mined, d)
    views.nodes.createOrReplaceTempView(f"{prefix}digest_base")
    views.edges.createOrReplaceTempView(f"{prefix}digest_match")


def sql_digests(spark, sf_dir):
    """Size and most frequent label of each digest's base graph, asked in SQL."""
    kg = commerce(spark, sf_dir)
    register_views(spark, kg, summarize.Fixed(VIEW_PATTERNS).measure(kg, 1, 6), prefix="gd_")
    text = """WITH l AS (SELECT b.pid, count(DISTINCT v.label) labels FROM gd_digest_base b JOIN gd_kg_vertices v ON v.vid = b.vid GROUP BY b.pid),
    m AS (SELECT pid, count(*) edges FROM gd_digest_match GROUP BY pid)
    SELECT d.pid, d.base_size, l.labels, m.edges FROM gd_digests d JOIN l ON d.pid = l.pid JOIN m ON d.pid = m.pid"""
    return spark.sql(text)


_PARTS = " UNION ALL ".join(f"SELECT {i} pid, (SELECT count(DISTINCT label) FROM v JOIN b{i}n USING (vid)) labels, (SELECT count(*) FROM b{i}e) edges" for i in range(len(VIEW_PATTERNS)))
QUERIES["sql_digests"] = sql_digests
ORACLE["sql_digests"] = f"WITH {_measured_sql(VIEW_PATTERNS, 6, granularity='category')}, k AS ({_PARTS}) SELECT pid, base_size, labels, edges FROM d JOIN k USING (pid)"
