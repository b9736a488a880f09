"""Studies do their whole job, and searches count what they would list."""

import random
from itertools import permutations

import pytest
from pyspark.sql import functions as F

from graphdigest.apps import keywords
from graphdigest.apps.cross import count_cross, search_cross
from graphdigest.functions.patterns import Pattern, canonical_code, pattern
from graphdigest.operators import counting
from graphdigest.operators import relational as ops
from graphdigest.operators import embeddings as emb
from graphdigest.operators.graphstats import keep_labelled, signature
from graphdigest.plans.frequent import mine_frequent_subgraphs
from graphdigest.queries import studies
from graphdigest.queries.graph import CHAIN, CROSS, STAR, TRIANGLE, commerce
from graphdigest.sources.graphs import KG
from tests.conftest import SMALL


def test_cross_graphs_have_every_edge(spark):
    kg = commerce(spark, SMALL)
    sales, supply = studies.cross_labels(kg)
    every = {r["elabel"] for r in kg.edges.select("elabel").distinct().collect()}
    assert not sales & supply and sales | supply == every >= {"contains", "filled_by"}
    rows = studies.QUERIES["w_cross"](spark, SMALL).collect()
    assert len(rows) == 20 and all(r["answers"] == r["whole"] for r in rows)
    assert any("contains" in r["code"] for r in rows) and any("filled_by" in r["code"] for r in rows)


TWINS = pattern("(c:Customer:BUILDING)-[located_in]->(n:Nation),(s:Supplier)-[based_in]->(n),(d:Customer:BUILDING)-[located_in]->(n)")
LOOP = pattern("(s:Supplier)-[supplies]->(p:Part:PROMO),(s)-[supplies]->(q:Part:PROMO),(t:Supplier)-[supplies]->(q)")


@pytest.mark.parametrize("q", [TRIANGLE, CHAIN, STAR, TWINS, LOOP])
def test_counts_and_edges_are_those_of_the_embeddings(spark, q):
    kg = keep_labelled(commerce(spark, SMALL).persisted())
    rows = emb.find_embeddings(kg, q).persist()
    assert counting.count_embeddings(kg, q) == rows.count() > 0
    assert {tuple(r) for r in counting.embedding_edges(kg, q).collect()} == {tuple(r) for r in emb.answer_edges(rows, q).collect()}


def test_cross_answers_are_counted_without_listing_them(spark):
    """Hub nations make a product of their customers and suppliers: 1.6e13 answers, which can't be listed."""
    kg = commerce(spark, SMALL)
    labels = list(studies.cross_labels(kg))
    graphs = [KG(kg.vertices, kg.edges.where(F.col("elabel").isin(*own))) for own in labels]
    for q in (CROSS, TWINS):
        assert count_cross(graphs, q, labels) == search_cross(graphs, q, labels).count() > 0
    n = 2000
    v = spark.createDataFrame([(0, "n", "n0")], "vid long, label string, uri string").unionByName(spark.range(1, 2 * n + 1).select(F.col("id").alias("vid"), F.when(F.col("id") <= n, "a").otherwise("b").alias("label"), F.concat(F.lit("v"), "id").alias("uri")))
    e = spark.range(1, 2 * n + 1).select(F.col("id").alias("src"), F.when(F.col("id") <= n, "x").otherwise("y").alias("elabel"), F.lit(0).cast("long").alias("dst"))
    hub = [KG(v, e.where("elabel = 'x'")), KG(v, e.where("elabel = 'y'"))]
    q = pattern("(p:a)-[x]->(n:n),(q:a)-[x]->(n),(r:b)-[y]->(n),(s:b)-[y]->(n)")
    assert count_cross(hub, q, [{"x"}, {"y"}]) == (n * (n - 1)) ** 2


def test_frequent_subgraphs_are_all_mined(spark):
    """Every pattern of one edge, however many; before, mining ended after 20 seconds with what it had."""
    kg = commerce(spark, SMALL).persisted()
    mined, views = mine_frequent_subgraphs(kg, 1, 3)
    assert len(mined.digests) == mined.verified == signature(kg).count() > 40
    rows = views.edges.groupBy("pid").count().collect()
    assert {r["pid"] for r in rows} == set(mined.digests)


def test_frequent_subgraphs_have_the_images_of_their_embeddings(spark):
    labels, links = "aabbab", [(0, "x", 1), (1, "x", 0), (0, "y", 2), (1, "y", 3), (4, "x", 0), (2, "x", 3), (3, "x", 4), (5, "y", 5)]
    kg = KG(spark.createDataFrame([(i, x, str(i)) for i, x in enumerate(labels)], "vid long, label string, uri string"), spark.createDataFrame(links, "src long, elabel string, dst long"))
    mined, views = mine_frequent_subgraphs(kg, 1, 5, allow_loops=True)
    nodes, edges = {}, {}
    for r in views.nodes.collect():
        nodes.setdefault(r["pid"], set()).add(r["vid"])
    for r in views.edges.collect():
        edges.setdefault(r["pid"], set()).add((r["src"], r["elabel"], r["dst"]))
    assert max(len(x.pattern.edges) for x in mined.digests.values()) >= 2 and len(mined.digests) > 10
    for x in mined.digests.values():
        p = x.pattern
        found = [m for m in permutations(range(6), len(p.nodes)) if all(labels[v] == p.nodes[u] for u, v in enumerate(m)) and all((m[a], e, m[b]) in links for a, e, b in p.edges)]
        assert nodes[x.pid] == {v for m in found for v in m} and edges[x.pid] == {(m[a], e, m[b]) for m in found for a, e, b in p.edges}
    two = {canonical_code(Pattern((labels[a], labels[b], labels[d]), ((0, e, 1), (1, f, 2)))) for a, e, b in links for c, f, d in links if b == c and len({a, b, d}) == 3}
    assert two and two <= {x.code for x in mined.digests.values()}


def test_digests_of_all_words_are_those_of_each(spark):
    kg = commerce(spark, SMALL, granularity="type").persisted()
    words = keywords.tokens(spark, SMALL).where("type IN ('Part', 'Nation', 'Customer')").where("token IN ('automobile', 'brass', 'nation', 'promo', 'furniture')").select("token", "vid").distinct().persist()
    tokens = sorted(r["token"] for r in words.select("token").distinct().collect())
    assert len(tokens) > 1
    both = keywords.suggest_many(kg, words, 5, b_p=5, allow_loops=False)
    for token in tokens[:2]:
        one = keywords.suggest(kg, words.where(F.col("token") == token).select("vid"), 5, b_p=5, allow_loops=False)
        assert [(x.digest.code, x.types) for x in both[token]] == [(x.digest.code, x.types) for x in one] != []


def test_words_see_digests_of_more_than_one_edge(spark, monkeypatch):
    seen = []
    many = keywords.suggest_many
    monkeypatch.setattr(keywords, "suggest_many", lambda *x, **o: seen.append(many(*x, **o)) or seen[0])
    rows = studies.QUERIES["w_keywords"](spark, SMALL).collect()
    sizes = [len(x.digest.pattern.edges) for found in seen[0].values() for x in found]
    assert len(rows) == len(seen[0]) == 50 and max(sizes) > 1


def test_cliques_are_counted_without_a_row_each(spark):
    """A complete graph of 1,200 vertices has 287 million triangles; listing them took a row each before the last check."""
    n = 1200
    v = spark.range(-600, n - 600)
    e = v.select(F.col("id").alias("a")).join(v.select(F.col("id").alias("b")), F.col("a") < F.col("b"))
    assert ops.count_cliques(e, 3).first()["n"] == n * (n - 1) * (n - 2) // 6
    rng = random.Random(3)
    some = spark.createDataFrame(sorted({tuple(sorted(rng.sample(range(-40, 160), 2))) for _ in range(2500)}), "a long, b long")
    for k in (3, 4):
        assert ops.count_cliques(some, k).first()["n"] == ops.cliques(some, k).count() > 0
    assert ops.count_cliques(some.limit(0), 3).first()["n"] == 0


def test_choices_of_views_score_as_searches_do(spark):
    """One pass for many choices and shares gives what a search for each gives (F4, F8, F9)."""
    from graphdigest.functions.patterns import pattern
    from graphdigest.operators import embeddings as emb
    from graphdigest.plans import search, summarize
    from graphdigest.queries.graph import ASKED, VIEW_PATTERNS
    from graphdigest.sources.graphs import build_commerce_graph

    kg = build_commerce_graph(spark, "/root/testdata/sf0.001").persisted()
    views = search.materialize(kg, summarize.Fixed(VIEW_PATTERNS).measure(kg, 1, 6), 1)
    twins = pattern("(o:Order:F)-[contains]->(p:Part:PROMO),(o)-[contains]->(q:Part:PROMO),(o)-[filled_by]->(s:Supplier)")
    asked = [(ASKED, [0, 1], (0.0, 0.03, 0.3)), (ASKED, [0, 1, 2], (0.0, 0.03)), (twins, [2], (0.0, 0.05, 1.0)), (twins, [0], (0.03,))]
    scored = search.score_choices(kg, views, 1, asked)
    for (q, chosen, shares), got in zip(asked, scored):
        direct = search.search_direct(kg, q)
        truth = emb.answer_items(direct.embeddings, q).persist()
        for share, (accuracy, visited) in zip(shares, got):
            a = search.search_with_views(kg, q, views, 1, chosen=chosen, delta_frac=share)
            assert (accuracy, visited) == (emb.answer_accuracy(emb.answer_items(a.embeddings, q), truth).first()["accuracy"], a.visited)
    assert search.direct_items(kg, [ASKED, twins]) == [search.search_direct(kg, q).visited for q in (ASKED, twins)]
    assert len({a for x in scored for a, _ in x}) >= 3


def test_views_of_mined_digests_come_from_their_classes(spark):
    """Base graphs by classes are those of matching every vertex (F4, F9)."""
    from graphdigest.plans import lattice, search
    from graphdigest.sources.graphs import build_commerce_graph

    kg = build_commerce_graph(spark, "/root/testdata/sf0.001").persisted()
    mined = lattice.mine_digests(kg, 1, 4, theta=0.01, allow_loops=False)
    assert mined.local is not None
    pids = sorted(mined.digests)[::3][:12]
    quick = search.materialize(kg, mined, 1, pids)
    kg.quotients.clear()
    slow = search.materialize(kg, mined, 1, pids)
    for name in ("nodes", "edges"):
        a, b = ({tuple(r) for r in getattr(x, name).collect()} for x in (quick, slow))
        assert a == b and a


@pytest.mark.parametrize("name, most", [("w_vary_hops", 3), ("w_vary_size", 1)])
def test_studies_make_the_graph_of_classes_once_for_a_number_of_hops(spark, monkeypatch, name, most):
    """runs that are compared share it, and its time counts in each."""
    from graphdigest.operators import quotient

    made, make = [], quotient._quotient
    monkeypatch.setattr(quotient, "_quotient", lambda kg, d: made.append(d) or make(kg, d))
    rows = studies.QUERIES[name](spark, SMALL).collect()
    assert len(made) == most and len(rows) == (6 if name == "w_vary_hops" else 9)


def test_parallel_runs_on_a_graph_read_its_schema_once(spark, monkeypatch):
    """the six runs of w_parallel each joined all edges with all vertices for it."""
    from graphdigest.plans import parallel
    from graphdigest.sources.graphs import build_commerce_graph

    kg, read, made = build_commerce_graph(spark, SMALL, granularity="type").persisted(), parallel.read_signature, []
    monkeypatch.setattr(parallel, "read_signature", lambda kg: made.append(kg) or read(kg))
    runs = [parallel.summarize_parallel(kg, 2, 1, 3, n=3, partitioner="hash", balance=balance, theta=0.005, allow_loops=False) for balance in (True, False)]
    assert len(made) == 1 and runs[0].chosen == runs[1].chosen != [] and runs[0].quality == runs[1].quality
