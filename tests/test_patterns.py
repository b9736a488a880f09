import random

from hypothesis import given, settings
from hypothesis import strategies as st

from graphdigest.functions.patterns import SEMANTICS, Pattern, canonical, canonical_code, canonical_order, collapse, covered_edges, equivalent, is_reduced, match_relation, pattern

P1 = pattern("(a:artist)-[plays_in]->(b:band),(a)-[style]->(g:genre),(a)-[scored]->(f:film)")


def draw(rng, labels="ab", edges="x", most=5):
    n = rng.randint(1, most)
    p = Pattern((rng.choice(labels),))
    for i in range(1, n):
        u = rng.randrange(i)
        p = p.with_edge(u, rng.choice(edges), i, rng.choice(labels)) if rng.random() < 0.5 else p.with_edge(i, rng.choice(edges), u, rng.choice(labels))
    if n > 1 and rng.random() < 0.5:
        p = p.with_edge(rng.randrange(n), rng.choice(edges), rng.randrange(n))
    return p


def test_parse():
    p = pattern("(o:Order:F)-[contains]->(p:Part:PROMO), (o)-[filled_by]->(s:Supplier)")
    assert p.nodes == ("Order:F", "Part:PROMO", "Supplier") and p.size == 5
    assert P1.size == 7


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000))
def test_code_ignores_numbering(seed):
    rng = random.Random(seed)
    p = draw(rng)
    order = list(range(len(p.nodes)))
    rng.shuffle(order)
    q = Pattern(tuple(p.nodes[order.index(i)] for i in range(len(order))), tuple(sorted((order[a], e, order[b]) for a, e, b in p.edges)))
    assert canonical_code(p) == canonical_code(q)
    assert canonical(canonical(p)) == canonical(p)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from(SEMANTICS), st.integers(1, 3))
def test_reduction_keeps_matches(seed, semantics, d):
    rng = random.Random(seed)
    p, graph = draw(rng), draw(rng, most=6)
    q, place = collapse(p, d, semantics)
    assert is_reduced(q, d, semantics) and collapse(q, d, semantics)[0] == q
    before, after = match_relation(p, graph, d, semantics), match_relation(q, graph, d, semantics)
    assert {(place[u], v) for u, v in before} == after


def test_reduction_examples():
    leaves = P1.with_edge(0, "plays_in", 4, "band").with_edge(0, "scored", 5, "film")
    assert canonical_code(collapse(leaves, 2)[0]) == canonical_code(P1)
    copies = P1.with_edge(4, "plays_in", 1, "artist").with_edge(4, "style", 2).with_edge(4, "scored", 3)
    assert canonical_code(collapse(copies, 2)[0]) == canonical_code(P1)
    assert equivalent(copies, P1, 2)
    chain = Pattern(("a",) * 4, ((0, "e", 1), (1, "e", 2), (2, "e", 3)))
    loop = collapse(chain, 1)[0]
    assert len(loop.nodes) == 3 and any(a == b for a, _, b in loop.edges)
    assert collapse(chain, 2)[0] == chain


def test_dominated_leaf():
    p = pattern("(a:x)-[e]->(b:y),(a)-[e]->(c:y),(c)-[f]->(d:z)")
    assert len(collapse(p, 1)[0].nodes) == 4
    assert len(collapse(p, 1, drop_dominated=True)[0].nodes) == 3


def test_coverage():
    asked = pattern("(a:artist)-[plays_in]->(b:band),(a)-[style]->(g:genre),(a)-[scored]->(f:film),(f)-[made_in]->(c:country)")
    assert covered_edges(P1, asked, 1) == {e for e in asked.edges if e[1] != "made_in"}


def test_canonical_forms_of_alike_nodes():
    star = Pattern(("h",) + ("x",) * 14, tuple((0, "e", i) for i in range(1, 15)))
    ring = Pattern(("x",) * 8, tuple((i, "e", (i + 1) % 8) for i in range(8)))
    rng = random.Random(1)
    for p in (star, ring):
        for _ in range(5):
            turn = list(range(len(p.nodes)))
            rng.shuffle(turn)
            q = Pattern(tuple(p.nodes[turn.index(i)] for i in range(len(turn))), tuple(sorted((turn[a], e, turn[b]) for a, e, b in p.edges)))
            assert canonical_code(q) == canonical_code(p)
            c, number = canonical_order(q)
            assert {(number[a], e, number[b]) for a, e, b in q.edges} == set(c.edges) and all(c.nodes[number[u]] == q.nodes[u] for u in range(len(turn)))
    assert canonical_code(ring) != canonical_code(Pattern(("x",) * 8, tuple((i, "e", (i + 1) % 4 + i // 4 * 4) for i in range(8))))
