"""Quotient graphs: vertices with the same labelled neighbourhood up to d hops as one weighted vertex.

Whether a vertex matches a pattern's node up to d hops depends on its label and on the labelled sets that d hops reach,
downstream and upstream. So vertices fall into classes that match alike, and a graph of classes, with the number of
vertices and edges behind each, gives every pattern the same members, base sizes and distances as the graph itself.
Two narrow joins a hop make it; mining then asks its hundreds of patterns of some thousand classes instead of all
vertices.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.functions.patterns import Pattern
from graphdigest.plans.lineage import durable
from graphdigest.sources.graphs import KG

#: A quotient with more than this share of the vertices is not worth its joins; the graph itself is used then.
WORTH = 0.5
#: Vertices and edges of a graph of classes that the driver holds at most (24 bytes each); a larger one stays distributed.
LOCAL_ROWS = 200_000


def _hop(kg: KG, named: DataFrame, forward: bool) -> DataFrame:
    """(vid, name): the next finer names, of a vertex's name and the set of its neighbours' names on one side. Pairs are
    made distinct before they are collected, so a hub's set has as many entries as there are different names."""
    near, far = ("src", "dst") if forward else ("dst", "src")
    seen = kg.edges.join(named.select(F.col("vid").alias("w"), F.col("name").alias("there")), F.col(far) == F.col("w")).select(F.col(near).alias("v"), F.struct("elabel", "there").alias("step")).distinct()
    sets = seen.groupBy("v").agg(F.sha2(F.to_json(F.array_sort(F.collect_list("step"))), 256).alias("set"))
    joined = named.join(sets, F.col("vid") == F.col("v"), "left")
    return durable(joined.select("vid", F.sha2(F.concat_ws("/", "name", F.coalesce("set", F.lit("-"))), 256).alias("name")))


def neighbourhood_classes(kg: KG, d: int) -> DataFrame:
    """(vid, cls): the least vertex of each vertex's class up to d hops."""
    label = kg.vertices.select("vid", F.col("label").alias("name"))
    down = up = label
    for _ in range(d):
        down, up = _hop(kg, down, True), _hop(kg, up, False)
    both = down.join(up.select(F.col("vid").alias("v"), F.col("name").alias("other")), F.col("vid") == F.col("v")).select("vid", "name", "other")
    heads = both.groupBy(F.col("name").alias("n1"), F.col("other").alias("n2")).agg(F.min("vid").alias("cls"))
    return durable(both.join(heads, (F.col("name") == F.col("n1")) & (F.col("other") == F.col("n2"))).select("vid", "cls"))


def quotient(kg: KG, d: int) -> KG:
    """The graph of classes: vertices(vid, label, uri, n) and edges(src, elabel, dst, n), n counting what is behind each;
    ``members`` (vid, cls) says which. The graph itself if classes are too many to help. Made once for a graph and d."""
    if d not in kg.quotients:
        kg.quotients[d] = _quotient(kg, d)
    return kg.quotients[d] or kg


def _quotient(kg: KG, d: int) -> KG | None:
    cls = neighbourhood_classes(kg, d)
    total = kg.vertices.count()
    counts = durable(cls.groupBy("cls").agg(F.count("*").alias("n")))
    if counts.count() > WORTH * total:
        return None
    heads = kg.vertices.join(counts, F.col("vid") == F.col("cls")).select("vid", "label", "uri", "n")
    a, b = cls.select(F.col("vid").alias("v1"), F.col("cls").alias("c1")), cls.select(F.col("vid").alias("v2"), F.col("cls").alias("c2"))
    edges = kg.edges.join(a, F.col("src") == F.col("v1")).join(b, F.col("dst") == F.col("v2")).groupBy(F.col("c1").alias("src"), "elabel", F.col("c2").alias("dst")).agg(F.count("*").alias("n"))
    return KG(durable(heads), durable(edges), members=cls)


@dataclass
class LocalClasses:
    """A small graph of classes as arrays, to ask patterns of without a job each."""

    vids: np.ndarray
    n: np.ndarray
    labels: dict[str, np.ndarray]  # which classes have a label
    edges: dict[tuple[str, str, str], tuple[np.ndarray, np.ndarray, np.ndarray]]  # by labels: source, target, how many

    @staticmethod
    def of(kg: KG) -> "LocalClasses | None":
        """Of a graph of classes with LOCAL_ROWS rows at most, counted before anything is fetched; made once for a graph."""
        if "local" not in kg.kept:
            kg.kept["local"] = LocalClasses._read(kg)
        return kg.kept["local"]

    @staticmethod
    def _read(kg: KG) -> "LocalClasses | None":
        if not kg.weighted or kg.vertices.count() + kg.edges.count() > LOCAL_ROWS:
            return None
        v = kg.vertices.select("vid", "label", "n").toPandas().sort_values("vid", ignore_index=True)
        e = kg.edges.toPandas()
        label = v["label"].to_numpy()
        vids = v["vid"].to_numpy()
        a, b = np.searchsorted(vids, e["src"].to_numpy()), np.searchsorted(vids, e["dst"].to_numpy())
        e = e.assign(a=a, b=b, la=label[a], lb=label[b])
        edges = {k: (g["a"].to_numpy(), g["b"].to_numpy(), g["n"].to_numpy()) for k, g in e.groupby(["la", "elabel", "lb"])}
        return LocalClasses(vids, v["n"].to_numpy().astype(float), {x: label == x for x in set(label)}, edges)

    def _refined(self, p: Pattern, rel: list[np.ndarray], forward: bool) -> list[np.ndarray]:
        out = [x.copy() for x in rel]
        for a, e, b in p.edges:
            src, dst, _ = self.edges.get((p.nodes[a], e, p.nodes[b]), (np.empty(0, np.int64),) * 3)
            held = np.zeros(len(self.vids), dtype=bool)
            if forward:
                held[src[rel[b][dst]]] = True
                out[a] &= held
            else:
                held[dst[rel[a][src]]] = True
                out[b] &= held
        return out

    def match(self, p: Pattern, d: int) -> list[np.ndarray]:
        """Classes of each node's d-hop members, by the definition (both sides from the labels, intersected)."""
        none = np.zeros(len(self.vids), dtype=bool)
        down = up = [self.labels.get(x, none) for x in p.nodes]
        for _ in range(d):
            down, up = self._refined(p, down, True), self._refined(p, up, False)
        return [x & y for x, y in zip(down, up)]

    def measure(self, p: Pattern, d: int) -> tuple[np.ndarray, int, int] | None:
        """Covered classes, vertices and edges of the base graph; none if a node has no member."""
        found = self.match(p, d)
        if not all(x.any() for x in found):
            return None
        spans: dict[tuple[str, str, str], np.ndarray] = {}
        for a, e, b in p.edges:
            key = (p.nodes[a], e, p.nodes[b])
            if key in self.edges:
                src, dst, _ = self.edges[key]
                spans[key] = spans.get(key, False) | (found[a][src] & found[b][dst])
        covered = np.logical_or.reduce(found)
        return covered, int(self.n[covered].sum()), int(sum(self.edges[k][2][m].sum() for k, m in spans.items()))

    def base(self, p: Pattern, d: int) -> tuple[np.ndarray, dict[tuple[str, str, str], tuple[np.ndarray, np.ndarray]]]:
        """Covered classes, and for each labels the classes (source, target) of the base graph's edges."""
        found = self.match(p, d)
        spans: dict[tuple[str, str, str], np.ndarray] = {}
        for a, e, b in p.edges:
            key = (p.nodes[a], e, p.nodes[b])
            if key in self.edges:
                src, dst, _ = self.edges[key]
                spans[key] = spans.get(key, False) | (found[a][src] & found[b][dst])
        return np.logical_or.reduce(found), {k: (self.vids[self.edges[k][0][m]], self.vids[self.edges[k][1][m]]) for k, m in spans.items()}

    def distances(self, some: list[np.ndarray], every: list[np.ndarray]) -> np.ndarray:
        """Jaccard distances of the vertices behind covered classes."""
        x, y = np.array(some, dtype=float), np.array(every, dtype=float)
        both = (x * self.n) @ y.T
        return 1 - both / ((x @ self.n)[:, None] + (y @ self.n)[None, :] - both)
