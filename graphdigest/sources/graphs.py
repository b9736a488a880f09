"""Knowledge graphs derived from the relational tables: labelled vertices and distinct labelled edges."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphdigest.plans.lineage import durable, sized

#: Vertex type codes; an id is the code times 2^40 plus the key, which other engines can repeat.
CODES = {name: i for i, name in enumerate("Region Nation Customer Supplier Part Order _ Event Document Page Host LinkTarget BenchItem Turn Conversation Vector Brand Size Priority Year Source Quality Toxic".split(), 1)}
SHIFT = 1 << 40
#: Turns that a conversation has at most in the content graph.
TURNS = 1 << 20
#: Words that a document has to share with the beginning of an item before the item is searched for in it.
QUOTED = 5


@dataclass
class KG:
    """vertices(vid, label, uri) and edges(src, elabel, dst), with their sizes once asked for. In a graph of classes both
    have n, how many vertices or edges a row stands for, and members (vid, cls) names the class of each vertex."""

    vertices: DataFrame
    edges: DataFrame
    _size: int | None = field(default=None, repr=False)
    members: DataFrame | None = field(default=None, repr=False)
    quotients: dict = field(default_factory=dict, repr=False)  # graphs of classes made of it, by hops
    labelled: DataFrame | None = field(default=None, repr=False)  # edges with their ends' labels, if they are kept
    kept: dict = field(default_factory=dict, repr=False)  # what has been read of the graph

    @property
    def weighted(self) -> bool:
        return self.members is not None

    @property
    def spark(self) -> SparkSession:
        return self.vertices.sparkSession

    @property
    def size(self) -> int:
        """Nodes and edges."""
        if self._size is None:
            rows = (self.vertices, self.edges)
            self._size = sum(x.agg(F.sum("n")).first()[0] or 0 for x in rows) if self.weighted else sum(x.count() for x in rows)
        return self._size

    def persisted(self) -> "KG":
        self.vertices, self.edges = self.vertices.persist(), self.edges.persist()
        return self


def vid(kind: str, key: Column) -> Column:
    return F.lit(CODES[kind] * SHIFT) + key.cast("long")


def _vertices(rows: DataFrame, kind: str, key: str, category: str | None = None, granularity: str = "category") -> DataFrame:
    label = F.lit(kind)
    if category and granularity != "type":
        label = F.concat(F.lit(f"{kind}:"), F.col(category).cast("string"))
    return rows.select(vid(kind, F.col(key)).alias("vid"), label.alias("label"), F.concat(F.lit(f"{kind}/"), F.col(key).cast("string")).alias("uri"))


def _edges(rows: DataFrame, a: tuple[str, str], label: str, b: tuple[str, str]) -> DataFrame:
    return rows.select(vid(a[0], F.col(a[1])).alias("src"), F.lit(label).alias("elabel"), vid(b[0], F.col(b[1])).alias("dst")).where("src IS NOT NULL AND dst IS NOT NULL")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def build_commerce_graph(spark: SparkSession, sf_dir: str, granularity: str = "category", closure: bool = False, values: bool = False) -> KG:
    """Regions, nations, customers, suppliers, parts and orders; lineitem gives edges. closure adds bought and
    buys_from; values adds brands, sizes, priorities and years as nodes; granularity is type, category or fine."""
    t = {n: load(spark, sf_dir, n) for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    parts = t["part"].withColumn("fine", F.concat_ws(":", "p_type", "p_brand"))
    nodes = [
        _vertices(t["region"], "Region", "r_regionkey", "r_name", granularity),
        _vertices(t["nation"], "Nation", "n_nationkey"),
        _vertices(t["customer"], "Customer", "c_custkey", "c_mktsegment", granularity),
        _vertices(t["supplier"], "Supplier", "s_suppkey"),
        _vertices(parts, "Part", "p_partkey", "fine" if granularity == "fine" else "p_type", granularity),
        _vertices(t["orders"], "Order", "o_orderkey", "o_orderstatus", granularity),
    ]
    items = t["lineitem"]
    links = [
        _edges(t["customer"], ("Customer", "c_custkey"), "located_in", ("Nation", "c_nationkey")),
        _edges(t["supplier"], ("Supplier", "s_suppkey"), "based_in", ("Nation", "s_nationkey")),
        _edges(t["nation"], ("Nation", "n_nationkey"), "part_of", ("Region", "n_regionkey")),
        _edges(t["orders"], ("Customer", "o_custkey"), "placed", ("Order", "o_orderkey")),
        _edges(items, ("Order", "l_orderkey"), "contains", ("Part", "l_partkey")),
        _edges(items, ("Order", "l_orderkey"), "filled_by", ("Supplier", "l_suppkey")),
        _edges(items, ("Supplier", "l_suppkey"), "supplies", ("Part", "l_partkey")),
    ]
    if closure:
        bought = items.join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
        links += [_edges(bought, ("Customer", "o_custkey"), "bought", ("Part", "l_partkey")), _edges(bought, ("Customer", "o_custkey"), "buys_from", ("Supplier", "l_suppkey"))]
    if values:
        for rows, owner, key, column, kind, label in ((t["part"], "Part", "p_partkey", F.col("p_brand"), "Brand", "has_brand"), (t["part"], "Part", "p_partkey", F.col("p_size").cast("string"), "Size", "has_size"), (t["orders"], "Order", "o_orderkey", F.col("o_orderpriority"), "Priority", "has_priority"), (t["orders"], "Order", "o_orderkey", F.year("o_orderdate").cast("string"), "Year", "ordered_in")):
            n, e = _value_nodes(rows, owner, key, column, kind, label)
            nodes.append(n)
            links.append(e)
    return KG(_union(nodes), _union(links).distinct())


def _value_nodes(rows: DataFrame, owner: str, key: str, column: Column, kind: str, label: str) -> tuple[DataFrame, DataFrame]:
    """Nodes for the different values of a column, however many. Their numbers are the leading 40 bits of the value's
    SHA-256, which other engines can repeat; values that share them (one pair of a million has a chance of 5e-7) would
    be one node."""
    number = F.conv(F.substring(F.sha2(F.col("value"), 256), 1, 10), 16, 10)
    named = rows.select(F.col(key).alias("key"), column.alias("value")).where("value IS NOT NULL").withColumn("n", number)
    values = named.groupBy("n").agg(F.min("value").alias("value"))
    nodes = values.select(vid(kind, F.col("n")).alias("vid"), F.lit(kind).alias("label"), F.concat(F.lit(f"{kind}/"), "value").alias("uri"))
    links = named.select(vid(owner, F.col("key")).alias("src"), F.lit(label).alias("elabel"), vid(kind, F.col("n")).alias("dst"))
    return nodes, links


def build_activity_graph(spark: SparkSession, sf_dir: str, granularity: str = "category") -> KG:
    """Customers and their events; each event is followed by the user's next."""
    customers, events = load(spark, sf_dir, "customer"), load(spark, sf_dir, "events")

    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    follows = events.select("event_id", F.lead("event_id").over(order).alias("next")).where("next IS NOT NULL")
    nodes = [_vertices(customers, "Customer", "c_custkey", "c_mktsegment", granularity), _vertices(events, "Event", "event_id", "event_type", granularity)]
    return KG(_union(nodes), _union([_edges(events, ("Customer", "user_id"), "performed", ("Event", "event_id")), _edges(follows, ("Event", "event_id"), "followed_by", ("Event", "next"))]).distinct())


def _quotes(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, item_id) of documents that hold an item's whole text: both are cut at white space, the hash of the item's
    first inner words meets those of all places of a document, and what meets is searched for."""
    named = items.where("text IS NOT NULL AND text <> ''").select("item_id", F.col("text").alias("sought"), F.split("text", r"\s+").alias("w"))
    inner = F.slice("w", 2, QUOTED)  # the first and last words may be parts of longer ones in the document
    long = named.where(F.size("w") >= QUOTED + 2).select("item_id", "sought", F.xxhash64(F.array_join(inner, " ")).alias("ih"))
    # the words are bound once for a text, as a variable; a column would be cut again for each place
    at = lambda w: F.transform(F.sequence(F.lit(1), F.greatest(F.size(w) - QUOTED + 1, F.lit(1))), lambda i: F.xxhash64(F.array_join(F.slice(w, i, QUOTED), " ")))
    hashed = docs.where("text IS NOT NULL").select("doc_id", F.array_distinct(F.transform(F.array(F.split("text", r"\s+")), at)[0]).alias("hs"))
    keys = durable(long)
    if keys.isEmpty():
        return docs.select("doc_id", F.lit(None).cast("long").alias("item_id")).limit(0)
    met = hashed.select("doc_id", F.explode("hs").alias("h")).join(sized(keys.select("item_id", "ih")), F.col("h") == F.col("ih")).select(F.col("doc_id").alias("d"), "item_id").distinct()
    both = docs.select("doc_id", "text").join(sized(durable(met)), F.col("doc_id") == F.col("d")).join(sized(keys.select(F.col("item_id").alias("i"), "sought")), F.col("item_id") == F.col("i"))
    return both.where(F.contains("text", "sought")).select("doc_id", "item_id").distinct()


def build_content_graph(spark: SparkSession, sf_dir: str, granularity: str = "category") -> KG:
    """Documents with source, quality and toxicity nodes, equal-text links to the first of its text and quotes of whole
    benchmark items; conversations with turns; pages with hosts and the targets of their links."""
    docs, labels, pages, turns, items = (load(spark, sf_dir, n) for n in ("documents", "labels", "pages", "conversations", "benchmark"))
    first = docs.groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("first"))
    same = docs.select("doc_id", F.sha2("text", 256).alias("h")).join(first, "h").where("doc_id <> first").select("first", "doc_id")
    hosts = pages.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.regexp_extract("url", r"://[^/]*/([a-z]{2})/", 1).alias("lang"))
    # a key of 40 bits, 20 of them for the turn; a reply answers the turn that is there before it
    turn = turns.select("conv_id", "turn", "role").distinct().withColumn("key", F.col("conv_id") * TURNS + F.col("turn"))
    before = turn.select("conv_id", "turn", "key").dropDuplicates(["key"]).withColumn("before", F.lag("key").over(Window.partitionBy("conv_id").orderBy("turn")))
    quotes = _quotes(docs, items)
    targets = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("target"))
    nodes = [
        _vertices(docs, "Document", "doc_id", "lang", granularity),
        _vertices(items, "BenchItem", "item_id"),
        _vertices(hosts, "Page", "page_id", "lang", granularity),
        _vertices(turn, "Turn", "key", "role", granularity),
        _vertices(turns.select("conv_id").distinct(), "Conversation", "conv_id"),
    ]
    links = [
        _edges(quotes, ("Document", "doc_id"), "quotes", ("BenchItem", "item_id")),
        _edges(same, ("Document", "first"), "same_text_as", ("Document", "doc_id")),
        _edges(turn, ("Turn", "key"), "in_conversation", ("Conversation", "conv_id")),
        _edges(before, ("Turn", "key"), "replies_to", ("Turn", "before")),
    ]
    for rows, owner, key, column, kind, label in ((docs, "Document", "doc_id", F.col("source"), "Source", "published_by"), (hosts, "Page", "page_id", F.col("host"), "Host", "hosted_on"), (targets, "Page", "page_id", F.col("target"), "LinkTarget", "links_to"), (labels, "Document", "doc_id", F.col("quality").cast("string"), "Quality", "rated"), (labels, "Document", "doc_id", F.col("toxic").cast("string"), "Toxic", "flagged")):
        n, e = _value_nodes(rows, owner, key, column, kind, label)
        nodes.append(n)
        links.append(e)
    return KG(_union(nodes), _union(links).distinct())


GRAPHS = {"commerce": build_commerce_graph, "activity": build_activity_graph, "content": build_content_graph}
