"""The 45-element example graph (genres, films, artists, bands, ...) with its printed scores."""

import pytest

from graphdigest.functions.patterns import pattern
from graphdigest.operators import matching
from graphdigest.operators.scores import digest_distance
from graphdigest.plans import diversify, summarize
from graphdigest.sources.graphs import KG

NODES = "genre g1 g2; film f1 f2 f3 f4; artist a1 a2 a3 a4 a5; band b1 b2 b3; country c1 c2; manager m1 m2; award w1 w2"
EDGES = "plays_in a1 b1 a2 b2 a3 b3; style a1 g1 a2 g1 a3 g2; scored a1 f1 a2 f1 a3 f2 a1 f2; based_in b1 c1 b2 c2; manages m1 b1 m2 b2; lives_in m1 c1 m2 c2; acts_in a4 f3 a5 f4; born_in a4 c1 a5 c1; made_in f3 c1 f4 c1; won a4 w1 f3 w1 f1 w2"
P = [
    "(a:artist)-[plays_in]->(b:band),(a)-[style]->(g:genre),(a)-[scored]->(f:film)",
    "(b:band)-[based_in]->(c:country),(m:manager)-[manages]->(b),(m)-[lives_in]->(c)",
    "(a:artist)-[acts_in]->(f:film),(a)-[born_in]->(c:country),(f)-[made_in]->(c)",
]


def example(spark, rename=False):
    ids, vertices, edges = {}, [], []
    for group in NODES.split("; "):
        label, *names = group.split()
        for x in names:
            ids[x] = len(ids) + 1
            vertices.append((ids[x], label, x))
    for group in EDGES.split("; "):
        label, *ends = group.split()
        label = "acts_in" if rename and label == "scored" else label
        edges += [(ids[a], label, ids[b]) for a, b in zip(ends[::2], ends[1::2])]
    return KG(spark.createDataFrame(vertices, "vid long, label string, uri string"), spark.createDataFrame(edges, "src long, elabel string, dst long"))


@pytest.fixture(scope="module")
def mined(spark):
    kg = example(spark)
    assert kg.size == 45
    return kg, summarize.Fixed([pattern(p) for p in P]).measure(kg, 2, 8)


def test_scores(mined):
    _, m = mined
    assert [m.digests[i].base_n for i in range(3)] == [10, 6, 5]
    assert [m.digests[i].base_size for i in range(3)] == [20, 12, 11]
    assert [m.digests[i].info for i in range(3)] == pytest.approx([7 / 18, 1 / 5, 11 / 60])
    s = summarize.score(m, 0.1)
    assert [s.diff[x] for x in ((0, 1), (0, 2), (1, 2))] == pytest.approx([6 / 7, 1, 9 / 10])
    assert [s.pair(*x) for x in ((0, 1), (0, 2), (1, 2))] == pytest.approx([0.615714, 0.615, 0.435], abs=1e-6)
    assert sorted(diversify.pick_diverse(s, 2)) == [0, 1] and s.quality([0, 1]) == pytest.approx(0.615714, abs=1e-6)


@pytest.mark.parametrize("mode", ["bitmap", "theta"])
def test_other_distances(mined, mode):
    _, m = mined
    rows = {(r["a"], r["b"]): r["diff"] for r in digest_distance(m.base_nodes(), mode).collect()}
    assert [rows[x] for x in ((0, 1), (0, 2), (1, 2))] == pytest.approx([6 / 7, 1, 9 / 10])


def test_anytime_trace(mined):
    _, m = mined
    choose, seen = diversify.Ranked(2, 1, summarize.score(m, 0.1)), []
    for pid in (2, 1, 0):
        seen.append(sorted(choose.add(pid)))
    assert seen == [[2], [1, 2], [0, 1]]
    assert {i: rows[0][1] for i, rows in choose.lists.items()} == {0: 1, 1: 0, 2: 0}


def test_semantics_differ(spark):
    kg = example(spark, rename=True)
    p = pattern(P[0].replace("scored", "acts_in"))
    ps = matching.PatternSet.of(spark, [p])
    n = {s: matching.base_nodes(matching.hop_match(kg, ps, 2, s)).count() for s in ("independent", "sequential", "coupled", "fixpoint")}
    assert n == {"independent": 12, "sequential": 10, "coupled": 10, "fixpoint": 10}
