"""Matching, mining, choosing, parallel and search methods against brute force and each other."""

import random

import pytest
from pyspark.sql import functions as F

from graphdigest.functions.patterns import SEMANTICS, Pattern, match_relation
from graphdigest.operators import embeddings, matching, partitioning, quotient
from graphdigest.operators.components import connected_components
from graphdigest.plans import diversify, lattice, parallel, search, summarize
from graphdigest.plans.diversify import Scores
from graphdigest.sources.graphs import KG, build_commerce_graph
from tests.conftest import SMALL


def random_graph(spark, seed):
    rng = random.Random(seed)
    n = rng.randint(6, 12)
    p = Pattern(tuple(rng.choice("ab") for _ in range(n)), tuple(sorted({(rng.randrange(n), rng.choice("xy"), rng.randrange(n)) for _ in range(3 * n)})))
    kg = KG(spark.createDataFrame([(i, x, str(i)) for i, x in enumerate(p.nodes)], "vid long, label string, uri string"), spark.createDataFrame([(a, e, b) for a, e, b in p.edges], "src long, elabel string, dst long"))
    return p, kg, rng


def random_pattern(rng):
    p = Pattern((rng.choice("ab"),))
    for i in range(1, rng.randint(2, 4)):
        u = rng.randrange(i)
        p = p.with_edge(u, rng.choice("xy"), i, rng.choice("ab")) if rng.random() < 0.5 else p.with_edge(i, rng.choice("xy"), u, rng.choice("ab"))
    return p


@pytest.mark.parametrize("semantics", SEMANTICS)
def test_matching_is_brute_force(spark, semantics):
    graph, kg, rng = random_graph(spark, 7)
    patterns = [random_pattern(rng) for _ in range(12)]
    ps = matching.PatternSet.of(spark, patterns)
    for d in (1, 2) if semantics != "fixpoint" else (1,):
        got = {(r["pid"], r["u"], r["vid"]) for r in matching.hop_match(kg, ps, d, semantics).collect()}
        assert got == {(i, u, v) for i, p in enumerate(patterns) for u, v in match_relation(p, graph, d, semantics)}


def test_levels_and_incremental_validation(spark):
    graph, kg, rng = random_graph(spark, 11)
    base = [random_pattern(rng) for _ in range(8)]
    grown, parents = [], {}
    for i, p in enumerate(base):
        grown.append(p.with_edge(0, "x", len(p.nodes), "a"))
        parents[i] = (i, {u: u for u in range(len(p.nodes))})
    d = 2
    before = matching.PatternSet.of(spark, base)
    levels = matching.hop_levels(kg, before, d)
    full = {(r["pid"], r["u"], r["vid"]) for r in levels.where((F.col("up") >= d) & (F.col("down") >= d)).collect()}
    assert full == {(i, u, v) for i, p in enumerate(base) for u, v in match_relation(p, graph, d)}
    ps = matching.PatternSet.of(spark, grown)
    exact = {tuple(r) for r in matching.hop_match(kg, ps, d).select("pid", "u", "vid").collect()}
    for workers in (None, parallel.Workers(partitioning.partition_hash(kg, 3), 3, False), parallel.Workers(partitioning.partition_hash(kg, 3), 3, True)):
        seeded = parallel.validate_level(kg, ps, d, parents, levels, workers=workers)
        assert {tuple(r) for r in parallel.members(seeded, d).collect()} == exact
    assert sum(workers.work()) > 0
    edges = matching.base_edges(kg, before, matching.hop_match(kg, before, d))
    literal = parallel.validate_level(kg, ps, d, parents, parent_edges=edges, incremental="base_only")
    assert {tuple(r) for r in literal.select("pid", "u", "vid").collect()} <= exact


def random_scores(rng, n):
    sets = [frozenset(rng.sample(range(20), rng.randint(1, 12))) for _ in range(n)]
    return Scores({i: rng.random() for i in range(n)}, {(i, j): 1 - len(sets[i] & sets[j]) / len(sets[i] | sets[j]) for i in range(n) for j in range(i + 1, n)}, rng.choice([0.1, 0.5, 0.9]))


def test_choosing():
    rng = random.Random(3)
    for _ in range(60):
        s = random_scores(rng, 8)
        k = rng.randint(1, 5)
        best = diversify.best_subset(s, k)[1]
        assert s.quality(diversify.pick_diverse(s, k)) >= best / 2 - 1e-9
        run = diversify.Ranked(k, max(1, k - 1), s)
        qualities = []
        for i in range(8):
            run.add(i)
            qualities.append(run.quality)
        filled = qualities[k:]
        assert filled == sorted(filled) and run.quality >= best / 2 - 1e-9
        swap = diversify.Swapping(k, s)
        for i in range(8):
            swap.add(i)
        assert len(swap.best) == k


@pytest.fixture(scope="module")
def commerce(spark):
    return build_commerce_graph(spark, SMALL, granularity="type").persisted()


def test_summarizers_agree(commerce):
    options = dict(theta=0.005, allow_loops=False)
    batch = summarize.summarize_batch(commerce, 4, 1, 5, **options)
    plain = summarize.summarize_batch(commerce, 4, 1, 5, classes=False, **options)
    assert batch.mined.local is not None and plain.mined.local is None
    measured = lambda s: {x.code: (x.base_n, x.base_size) for x in s.mined.digests.values()}
    assert measured(batch) == measured(plain) and batch.quality == pytest.approx(plain.quality)
    last = list(summarize.summarize_anytime(commerce, 4, 1, 5, **options))[-1]
    assert last.quality >= batch.quality - 1e-9
    small = summarize.summarize_batch(commerce, 4, 1, 3, **options)
    for partitioner, balance, b_p, want in (("hash", True, 5, batch), ("hash", False, 5, batch), ("ldg", True, 3, small), ("multilevel", False, 3, small)):
        side = parallel.summarize_parallel(commerce, 4, 1, b_p, n=3, partitioner=partitioner, balance=balance, **options)
        assert {x.code: (x.base_n, x.base_size) for x in side.digests.values()} == measured(want)
        assert side.quality == pytest.approx(want.quality)
        assert all(sum(s.work) > 0 for s in side.steps)
    assert diversify.best_subset(batch.scores, 4)[1] <= 2 * batch.quality


def test_classes_change_no_digest(spark):
    for seed, d in ((2, 1), (3, 2)):
        _, kg, _ = random_graph(spark, seed)
        for b_p in (4,):
            whole = lattice.mine_digests(kg, d, b_p, classes=False)
            kg.quotients[d] = quotient._quotient(kg, d) or KG(kg.vertices.withColumn("n", F.lit(1)), kg.edges.withColumn("n", F.lit(1)), members=kg.vertices.select("vid", F.col("vid").alias("cls")))
            for local in (200_000, 0):  # arrays on the driver, or joins
                quotient.LOCAL_ROWS, kept = local, quotient.LOCAL_ROWS
                mined = lattice.mine_digests(kg, d, b_p)
                quotient.LOCAL_ROWS = kept
                assert (mined.local is None) == (local == 0)
                assert {x.code: (x.base_n, x.base_size) for x in mined.digests.values()} == {x.code: (x.base_n, x.base_size) for x in whole.digests.values()}
                pids = sorted(mined.digests)[:12]
                code = {x.code: p for p, x in whole.digests.items()}
                same = whole.distances(sorted(whole.digests), sorted(whole.digests))
                for (a, b), v in mined.distances(pids, pids).items():
                    x, y = sorted((code[mined.digests[a].code], code[mined.digests[b].code]))
                    assert same[x, y] == pytest.approx(v)


def test_balance_spreads_a_super_node(spark):
    """Everyone lives in one place: unbalanced, its edges are one worker's."""
    people, n = 400, 4
    vertices = [(i, "Person", f"p{i}") for i in range(people)] + [(1000, "Place", "c"), (1001, "Land", "l")]
    edges = [(i, "lives_in", 1000) for i in range(people)] + [(1000, "part_of", 1001)]
    kg = KG(spark.createDataFrame(vertices, "vid long, label string, uri string"), spark.createDataFrame(edges, "src long, elabel string, dst long"))
    ratio = {}
    for balance in (True, False):
        run = parallel.summarize_parallel(kg, 2, 1, 5, n=n, partitioner="hash", balance=balance)
        work = [sum(x) for x in zip(*(s.work for s in run.steps))]
        ratio[balance] = max(work) * n / sum(work)
    assert ratio[True] < 1.3 < 1.6 < ratio[False]


def test_a_deadline_cancels(commerce):
    import time

    began = time.time()
    snaps = list(summarize.summarize_anytime(commerce, 4, 1, 6, t_max=0.3, classes=False))
    assert time.time() - began < 6 and len(snaps) < 40


def test_mined_digests_cover_embeddings_and_search_is_exact(commerce):
    mined = lattice.mine_digests(commerce, 1, 5, theta=0.005, allow_loops=False)
    views = search.materialize(commerce, mined, 1)
    q = next(x.pattern for x in mined.digests.values() if len(x.pattern.edges) == 2)
    exact = search.search_direct(commerce, q)
    mine = search.search_with_views(commerce, q, views, 1)
    assert mine.covered
    assert embeddings.answer_accuracy(embeddings.answer_items(mine.embeddings, q), embeddings.answer_items(exact.embeddings, q)).first()["accuracy"] == 1.0
    chosen = search.select_views(q, mined.digests, 1, budget=4000, guard="enum3")
    assert sum(mined.digests[p].base_size for p in chosen) <= 4000


def test_partitions_balance(commerce):
    for name in ("hash", "ldg"):
        rows = partitioning.load_report(commerce, partitioning.PARTITIONERS[name](commerce, 4)).collect()
        assert sum(r["vertices"] for r in rows) == commerce.vertices.count()
        assert max(r["vertices"] for r in rows) <= 1.35 * commerce.vertices.count() / 4
    units = {i: c for i, c in enumerate([5, 3, 3, 2, 2, 1])}
    load = [0, 0, 0]
    for u, j in partitioning.assign_units(units, 3).items():
        load[j] += units[u]
    assert max(load) <= 2 * 6


def test_components(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(30)] + [(200, i) for i in range(201, 260)]
    got = {r["id"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    root = {x: x for e in edges for x in e}
    for _ in range(200):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    assert got == root
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0
