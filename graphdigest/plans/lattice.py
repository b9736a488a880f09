"""Level-wise mining of reduced digests. A level costs one batch of joins whatever the number of its patterns; the
driver holds patterns and one row of measures each."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.functions.patterns import Pattern, canonical, canonical_code, collapse
from graphdigest.operators import matching
from graphdigest.operators.graphstats import drop_frequent_labels, label_counts, signature
from graphdigest.operators.matching import PatternSet
from graphdigest.operators.quotient import LocalClasses, quotient
from graphdigest.operators.scores import digest_distance, new_distance
from graphdigest.plans.lineage import durable
from graphdigest.sources.graphs import KG

#: Patterns verified by one batch of joins.
BATCH = 400

Signature = list[tuple[str, str, str]]


@dataclass
class Digest:
    pid: int
    pattern: Pattern
    code: str
    base_n: int
    base_size: int
    supp: float
    info: float


@dataclass
class Mined:
    """Digests by number, base_nodes(pid, vid) of each batch, the lattice, and counts of what happened to candidates."""

    digests: dict[int, Digest] = field(default_factory=dict)
    base: list[DataFrame] = field(default_factory=list)
    matches: list[DataFrame] = field(default_factory=list)
    parents: dict[int, set[int]] = field(default_factory=dict)
    generated: int = 0
    verified: int = 0
    copied: int = 0
    rejected: int = 0
    graph: KG | None = None  # that the vertices of base belong to, which may be one of classes
    local: LocalClasses | None = None  # that graph on the driver, if it is small; then masks take the place of base
    masks: dict[int, np.ndarray] = field(default_factory=dict)
    wanted: np.ndarray | None = None

    def weights(self) -> DataFrame | None:
        """(vid, w): how many vertices each one of base stands for, if not one."""
        return self.graph.vertices.select("vid", F.col("n").cast("double").alias("w")) if self.graph is not None and self.graph.weighted else None

    def base_nodes(self) -> DataFrame:
        """(pid, vid), the vertices being classes if the graph is one of classes."""
        if self.local is not None:
            rows = [(pid, int(v)) for pid, m in self.masks.items() for v in self.local.vids[m]]
            return self.graph.spark.createDataFrame(rows, "pid int, vid long")
        out = self.base[0]
        for x in self.base[1:]:
            out = out.unionByName(x)
        return out

    def distances(self, some: list[int], every: list[int]) -> dict[tuple[int, int], float]:
        """Distances of every pair a < b of which one is in ``some``; one number a pair comes to the driver."""
        if self.local is not None:
            found = self.local.distances([self.masks[p] for p in some], [self.masks[p] for p in every])
            return {(min(p, q), max(p, q)): float(found[i, j]) for i, p in enumerate(some) for j, q in enumerate(every) if p != q}
        base = self.base_nodes().where(F.col("pid").isin(every))
        rows = digest_distance(base, weights=self.weights()) if len(some) == len(every) else new_distance(base, some, self.weights())
        return {(r["a"], r["b"]): r["diff"] for r in rows.select("a", "b", "diff").toLocalIterator()}

    def covered(self) -> DataFrame:
        """(pid, vid): base nodes as vertices of the whole graph."""
        if self.weights() is None:
            return self.base_nodes()
        members = self.graph.members.select(F.col("vid").alias("member"), "cls")
        return self.base_nodes().join(members, F.col("vid") == F.col("cls")).select("pid", F.col("member").alias("vid"))

    def maximal(self) -> list[int]:
        inner = {p for ps in self.parents.values() for p in ps}
        return [pid for pid in self.digests if pid not in inner]


def read_signature(kg: KG) -> Signature:
    return sorted((r["src_label"], r["elabel"], r["dst_label"]) for r in signature(kg).collect())


def grow_candidates(p: Pattern, edges: Signature, b_p: int, allow_loops: bool = True) -> Iterator[Pattern]:
    """Patterns with one edge more that the graph's signature allows: to or from a new node, or between old ones."""
    for a, e, b in edges:
        for u, label in enumerate(p.nodes):
            if p.size + 2 <= b_p:
                if label == a:
                    yield p.with_edge(u, e, len(p.nodes), b)
                if label == b:
                    yield p.with_edge(len(p.nodes), e, u, a)
            if p.size + 1 <= b_p and label == a:
                for v, other in enumerate(p.nodes):
                    if other == b and (u, e, v) not in p.edges and (u != v or allow_loops):
                        yield p.with_edge(u, e, v)


def mine_levels(kg: KG, d: int, b_p: int, theta: float = 0.0, theta_mode: str = "prune", label_drop_frac: float = 0.0, semantics: str = "independent", reduce: bool = True, allow_loops: bool = True, must_cover: DataFrame | np.ndarray | None = None, batch: int = BATCH, keep_matches: bool = False, classes: bool = True, best_first: bool = False, must_have: tuple[str, str, str] | None = None) -> Iterator[tuple[Mined, list[Digest]]]:
    """Yield the state and the new digests after every verified batch.

    theta is a floor of support: prune also stops growing below it (support isn't anti-monotone, so that may lose
    digests), filter only leaves them out. reduce=False keeps patterns as they were grown. must_cover(vid) keeps only
    digests whose base has one of these vertices, an array one of these classes. Candidates equivalent to one seen before are copied, not verified.
    classes matches on the graph of neighbourhood classes, which gives the same digests and measures (independent
    semantics only). best_first verifies, batch by batch, the candidates that may be most informative, of any level.
    must_have mines only patterns with an edge of these labels.
    """
    whole = drop_frequent_labels(kg, label_drop_frac)
    kg = quotient(whole, d) if classes and semantics == "independent" and not whole.weighted else whole
    if isinstance(must_cover, DataFrame) and kg.weighted:
        must_cover = kg.members.join(must_cover.select(F.col("vid").alias("w")), F.col("vid") == F.col("w"), "left_semi").select(F.col("cls").alias("vid")).distinct()
    if "rows" not in kg.kept:
        kg.kept["rows"] = signature(kg).collect(), label_counts(kg).collect()  # a row for labels
    rows, each = kg.kept["rows"] if kg.weighted else kg.kept.pop("rows")
    out = Mined(graph=kg, local=None if keep_matches else LocalClasses.of(kg))
    if isinstance(must_cover, np.ndarray):
        if out.local is None:
            raise ValueError("classes to cover are those of a graph of classes on the driver")
        out.wanted = np.isin(out.local.vids, must_cover)
    edges, seen = sorted((r["src_label"], r["elabel"], r["dst_label"]) for r in rows), {}
    counts = {r["label"]: r["n"] for r in each}
    spans = {(r["src_label"], r["elabel"], r["dst_label"]): r["n"] for r in rows}
    front: list[tuple[Pattern, int | None]] = [(Pattern((label,)), None) for label in sorted(counts) if must_have is None or label == must_have[0]]
    n = 0
    if best_first:
        yield from _best_first(kg, out, edges, counts, spans, front, d, b_p, theta, theta_mode, reduce, allow_loops, must_cover, batch)
        return
    while front:
        fresh: dict[str, tuple[Pattern, set[int]]] = {}
        for p, pid in front:
            for grown in grow_candidates(p, edges if p.edges or must_have is None else [must_have], b_p, allow_loops):
                out.generated += 1
                q = collapse(grown, d, semantics)[0] if reduce else grown
                code = canonical_code(q)
                if code in seen:
                    out.copied += 1
                    if pid is not None and seen[code] is not None and seen[code] != pid:
                        out.parents.setdefault(seen[code], set()).add(pid)
                elif q.edges:
                    out.copied += code in fresh
                    fresh.setdefault(code, (canonical(q), set()))[1].update(() if pid is None else (pid,))
        front, todo = [], sorted(fresh.items())
        for at in range(0, len(todo), batch):
            part = {n + i: c for i, c in enumerate(todo[at : at + batch])}
            n += len(part)
            matches, rows = _verified(kg, out, {pid: p for pid, (_, (p, _)) in part.items()}, d, semantics, b_p, must_cover)
            out.verified += len(part)
            new = []
            for pid, (code, (p, parents)) in part.items():
                r = rows.get(pid)
                seen[code] = pid if r else None
                if r is None or (r["supp"] < theta and theta_mode == "prune"):
                    out.rejected += 1
                    continue
                front.append((p, pid))
                if r["supp"] >= theta:
                    out.parents[pid] = parents
                    new.append(Digest(pid, p, code, r["base_n"], r["base_size"], r["supp"], r["info"]))
            if new:
                out.digests.update((x.pid, x) for x in new)
                kept = [x.pid for x in new]
                if matches is not None:
                    out.base.append(durable(matching.base_nodes(matches.where(F.col("pid").isin(kept)))))
                if keep_matches:
                    out.matches.append(matches.where(F.col("pid").isin(kept)))
            yield out, new


def _verified(kg: KG, out: Mined, patterns: dict[int, Pattern], d: int, semantics: str, b_p: int, must_cover: DataFrame | None) -> tuple[DataFrame | None, dict]:
    """Matches of some patterns, and a row of measures for each that is a digest; without matches on a local graph."""
    if out.local is not None:
        found = {pid: out.local.measure(p, d) for pid, p in patterns.items()}
        if must_cover is not None:
            if out.wanted is None:
                out.wanted = np.isin(out.local.vids, [r["vid"] for r in must_cover.select("vid").distinct().collect()])  # classes
            found = {pid: x if x is not None and (x[0] & out.wanted).any() else None for pid, x in found.items()}
        out.masks.update((pid, x[0]) for pid, x in found.items() if x is not None)
        share = {pid: (x[1] + x[2]) / kg.size for pid, x in found.items() if x is not None}
        return None, {pid: {"base_n": found[pid][1], "base_size": found[pid][1] + found[pid][2], "supp": s, "info": patterns[pid].size / b_p * s} for pid, s in share.items()}
    ps = PatternSet.of(kg.spark, patterns)
    matches = durable(matching.hop_match(kg, ps, d, semantics))
    measured = matching.measure(kg, ps, matches, b_p)
    if must_cover is not None:
        hit = matches.join(must_cover.select(F.col("vid").alias("w")), F.col("vid") == F.col("w"), "left_semi").select(F.col("pid").alias("h")).distinct()
        measured = measured.join(hit, F.col("pid") == F.col("h"), "left_semi")
    return matches, {r["pid"]: r for r in measured.collect()}  # a row a pattern


def _best_first(kg: KG, out: Mined, edges: Signature, counts: dict, spans: dict, front: list, d: int, b_p: int, theta: float, theta_mode: str, reduce: bool, allow_loops: bool, must_cover: DataFrame | None, batch: int) -> Iterator[tuple[Mined, list[Digest]]]:
    """Verify the candidates with the largest bound of informativeness first. A child's members are its parent's and
    vertices of its new label, its edges are its parent's and those of its new edge's labels; that bounds its base."""
    heap: list = []
    seen: dict[str, int | None] = {}
    parents: dict[str, set[int]] = {}

    def push(p: Pattern, pid: int | None, base: int) -> None:
        for grown in grow_candidates(p, edges, b_p, allow_loops):
            out.generated += 1
            q = collapse(grown, d)[0] if reduce else grown
            c = canonical(q)
            code = canonical_code(c)
            if pid is not None:
                parents.setdefault(code, set()).add(pid)
            if not q.edges or code in seen:
                out.copied += bool(q.edges)
                continue
            seen[code] = None
            a, e, b = next(x for x in grown.edges if x not in p.edges)
            new = counts.get(grown.nodes[-1], 0) if len(grown.nodes) > len(p.nodes) else 0
            bound = base + new + spans.get((grown.nodes[a], e, grown.nodes[b]), 0)
            heapq.heappush(heap, (-c.size * bound, code, c))

    for p, _ in front:
        push(p, None, counts[p.nodes[0]])
    n = 0
    while heap:
        part = {n + i: heapq.heappop(heap)[1:] for i in range(min(batch, len(heap)))}
        n += len(part)
        matches, rows = _verified(kg, out, {pid: p for pid, (_, p) in part.items()}, d, "independent", b_p, must_cover)
        out.verified += len(part)
        new = []
        for pid, (code, p) in part.items():
            r = rows.get(pid)
            if r is None or (r["supp"] < theta and theta_mode == "prune"):
                out.rejected += 1
                continue
            seen[code] = pid
            push(p, pid, r["base_size"])
            if r["supp"] >= theta:
                new.append(Digest(pid, p, code, r["base_n"], r["base_size"], r["supp"], r["info"]))
        for x in new:
            out.digests[x.pid] = x
        out.parents.update((x.pid, parents[x.code]) for x in new if x.code in parents)
        if new and matches is not None:
            out.base.append(durable(matching.base_nodes(matches.where(F.col("pid").isin([x.pid for x in new])))))
        yield out, new


def mine_digests(kg: KG, d: int, b_p: int, scope: str = "all", **options) -> Mined:
    """The whole lattice; scope="maximal" leaves only digests that no other one grew from."""
    out = Mined()
    for out, _ in mine_levels(kg, d, b_p, **options):
        pass
    if scope == "maximal":
        out.digests = {pid: out.digests[pid] for pid in out.maximal()}
    return out


def digest_frame(kg: KG, mined: Mined) -> DataFrame:
    """digests(pid, code, n_nodes, n_edges, size, base_size, supp, info)."""
    rows = [(x.pid, x.code, len(x.pattern.nodes), len(x.pattern.edges), x.pattern.size, x.base_size, x.supp, x.info) for x in mined.digests.values()]
    return kg.spark.createDataFrame(rows, "pid int, code string, n_nodes int, n_edges int, size int, base_size long, supp double, info double")
