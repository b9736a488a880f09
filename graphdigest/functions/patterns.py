"""Small labelled patterns: identity, self-matching, reduction and coverage. Patterns have at most a handful of nodes,
so these functions are plain Python; everything that touches the graph is a DataFrame operator."""

from __future__ import annotations

import re
from dataclasses import dataclass

SEMANTICS = ("independent", "sequential", "coupled", "fixpoint")


@dataclass(frozen=True)
class Pattern:
    """Node labels, and edges (source node, edge label, target node)."""

    nodes: tuple[str, ...]
    edges: tuple[tuple[int, str, int], ...] = ()

    @property
    def size(self) -> int:
        return len(self.nodes) + len(self.edges)

    def connected(self) -> bool:
        seen, todo = {0}, [0]
        while todo:
            u = todo.pop()
            for a, _, b in self.edges:
                for v in ((b,) if a == u else ()) + ((a,) if b == u else ()):
                    if v not in seen:
                        seen.add(v)
                        todo.append(v)
        return len(seen) == len(self.nodes)

    def with_edge(self, a: int, label: str, b: int, new: str | None = None) -> "Pattern":
        """One edge more; ``new`` is the label of a node that comes with it, at the next number."""
        return Pattern(self.nodes + ((new,) if new is not None else ()), tuple(sorted({*self.edges, (a, label, b)})))


def pattern(text: str) -> Pattern:
    """Parse ``(o:Order:F)-[contains]->(p:Part:PROMO), (o)-[filled_by]->(s:Supplier)``; a name stands for one node."""
    names: dict[str, int] = {}
    labels: list[str] = []
    edges = []

    def node(spec: str) -> int:
        name, _, label = spec.partition(":")
        if name not in names:
            if not label:
                raise ValueError(f"node {name!r} has no label at its first place")
            names[name] = len(labels)
            labels.append(label)
        elif label and labels[names[name]] != label:
            raise ValueError(f"node {name!r} has two labels")
        return names[name]

    for m in re.finditer(r"\(([^()]+)\)(?:\s*-\[([^\]]+)\]->\s*\(([^()]+)\))?", text):
        a = node(m[1].strip())
        if m[2]:
            edges.append((a, m[2].strip(), node(m[3].strip())))
    out = Pattern(tuple(labels), tuple(sorted(set(edges))))
    if not labels or not out.connected():
        raise ValueError(f"no connected pattern: {text!r}")
    return out


def _refined(p: Pattern, colour: list) -> list[int]:
    """Ranks of the coarsest colours that are finer than the given ones and tell neighbourhoods apart."""
    kinds = 0
    while True:
        key = [(colour[u], sorted((e, colour[b]) for a, e, b in p.edges if a == u), sorted((e, colour[a]) for a, e, b in p.edges if b == u)) for u in range(len(p.nodes))]
        order = sorted(range(len(p.nodes)), key=lambda u: key[u])
        rank, at = [0] * len(p.nodes), 0
        for i, u in enumerate(order):
            at += i > 0 and key[u] != key[order[i - 1]]
            rank[u] = at
        if at + 1 == kinds:
            return rank
        colour, kinds = rank, at + 1


def _swappable(p: Pattern, u: int, v: int) -> bool:
    """Exchanging two nodes leaves the pattern as it is."""
    turn = {u: v, v: u}
    return p.nodes[u] == p.nodes[v] and {(turn.get(a, a), e, turn.get(b, b)) for a, e, b in p.edges} == set(p.edges)


def canonical_order(p: Pattern) -> tuple[Pattern, tuple[int, ...]]:
    """The same pattern for all numberings of its nodes, and the new number of each node. Nodes that refinement leaves
    alike are told apart one after the other; of nodes that can be exchanged only one is tried."""
    best = None
    todo = [_refined(p, list(p.nodes))]
    while todo:
        rank = todo.pop()
        open_ = [c for c in sorted(set(rank)) if rank.count(c) > 1]
        if not open_:
            order = sorted(range(len(rank)), key=rank.__getitem__)
            now = (tuple(p.nodes[u] for u in order), tuple(sorted((rank[a], e, rank[b]) for a, e, b in p.edges)), tuple(rank))
            best = now if best is None or now[:2] < best[:2] else best
            continue
        tried: list[int] = []
        for u in (u for u, c in enumerate(rank) if c == open_[0]):
            if not any(_swappable(p, u, v) for v in tried):
                tried.append(u)
                todo.append(_refined(p, [(c, c == open_[0] and w != u) for w, c in enumerate(rank)]))
    return Pattern(*best[:2]), best[2]


def canonical(p: Pattern) -> Pattern:
    return canonical_order(p)[0]


def canonical_code(p: Pattern) -> str:
    c = canonical(p)
    return "|".join(c.nodes) + "#" + "|".join(f"{a}-{e}>{b}" for a, e, b in c.edges)


def _pass(p: Pattern, q: Pattern, rel: set, forward: bool) -> set:
    """Pairs of rel whose pattern edges (outgoing if forward) have a counterpart that ends in rel."""
    kept = set()
    for u, v in rel:
        for a, e, b in p.edges:
            mine, other = (a, b) if forward else (b, a)
            if mine == u and not any((x if forward else y) == v and f == e and (other, y if forward else x) in rel for x, f, y in q.edges):
                break
        else:
            kept.add((u, v))
    return kept


def match_relation(p: Pattern, q: Pattern, d: int, semantics: str = "independent") -> set[tuple[int, int]]:
    """Pairs (node of p, node of q) that match up to d hops, with q taken as a graph."""
    start = {(u, v) for u in range(len(p.nodes)) for v in range(len(q.nodes)) if p.nodes[u] == q.nodes[v]}
    if semantics in ("coupled", "fixpoint"):
        now, rounds = start, 0
        while semantics == "fixpoint" or rounds < d:
            nxt = _pass(p, q, now, True) & _pass(p, q, now, False)
            if nxt == now:
                break
            now, rounds = nxt, rounds + 1
        return now
    down = start
    for _ in range(d):
        down = _pass(p, q, down, True)
    up = start if semantics == "independent" else down
    for _ in range(d):
        up = _pass(p, q, up, False)
    return up & down


def precedes(p: Pattern, q: Pattern, d: int, semantics: str = "independent") -> bool:
    """Every node of p matches a node of q."""
    return {u for u, _ in match_relation(p, q, d, semantics)} == set(range(len(p.nodes)))


def equivalent(p: Pattern, q: Pattern, d: int, semantics: str = "independent") -> bool:
    """A match relation of p in q qualifies whose inverse does so too."""
    there, back = match_relation(p, q, d, semantics), match_relation(q, p, d, semantics)
    both = {(u, v) for u, v in there if (v, u) in back}
    return {u for u, _ in both} == set(range(len(p.nodes))) and {v for _, v in both} == set(range(len(q.nodes)))


def collapse(p: Pattern, d: int, semantics: str = "independent", drop_dominated: bool = False) -> tuple[Pattern, tuple[int, ...]]:
    """The reduced pattern, and for each node of p the node that stands for it: nodes that match each other merge,
    until none do. drop_dominated also removes end nodes that another end of the same parent's edges covers."""
    place = list(range(len(p.nodes)))
    while True:
        rel = match_relation(p, p, d, semantics)
        rep = [min(v for v in range(len(p.nodes)) if (u, v) in rel and (v, u) in rel) for u in range(len(p.nodes))]
        kept = sorted(set(rep))
        if len(kept) == len(p.nodes):
            break
        number = {u: i for i, u in enumerate(kept)}
        p = Pattern(tuple(p.nodes[u] for u in kept), tuple(sorted({(number[rep[a]], e, number[rep[b]]) for a, e, b in p.edges})))
        place = [number[rep[u]] for u in place]
    while drop_dominated:
        rel = match_relation(p, p, d, semantics)
        leaf = lambda u: sum(u in (a, b) for a, _, b in p.edges) == 1
        ties = lambda u: {(a, e) for a, e, b in p.edges if b == u} | {(e, b) for a, e, b in p.edges if a == u}
        gone = next((u for u, v in sorted(rel) if u != v and leaf(u) and ties(u) <= ties(v)), None)
        if gone is None:
            break
        to = next(v for u, v in sorted(rel) if u == gone and u != v and ties(u) <= ties(v))
        shift = lambda x: x - (x > gone)
        p = Pattern(p.nodes[:gone] + p.nodes[gone + 1 :], tuple((shift(a), e, shift(b)) for a, e, b in p.edges if gone not in (a, b)))
        place = [shift(to if x == gone else x) for x in place]
    return p, tuple(place)


def is_reduced(p: Pattern, d: int, semantics: str = "independent") -> bool:
    return len(collapse(p, d, semantics)[0].nodes) == len(p.nodes)


def covered_edges(digest: Pattern, query: Pattern, d: int, semantics: str = "independent") -> set[tuple[int, str, int]]:
    """Edges of the query that edges of the digest match onto; none unless every node of the digest has a match."""
    rel = match_relation(digest, query, d, semantics)
    if {u for u, _ in rel} != set(range(len(digest.nodes))):
        return set()
    return {(x, e, y) for a, e, b in digest.edges for x, f, y in query.edges if e == f and (a, x) in rel and (b, y) in rel}

