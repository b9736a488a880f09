"""Registered queries of the graph methods, with their oracles."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphdigest.apps import facts, keywords
from graphdigest.apps.cross import search_cross
from graphdigest.apps.workloads import generate_queries
from graphdigest.functions.patterns import Pattern, canonical_code, pattern
from graphdigest.operators import embeddings as emb
from graphdigest.operators import graphstats as gs
from graphdigest.operators import matching, partitioning, scores
from graphdigest.operators.components import connected_components
from graphdigest.plans import lattice, search, summarize
from graphdigest.plans.frequent import mine_frequent_subgraphs
from graphdigest.plans.lineage import durable
from graphdigest.plans.parallel import bit_vectors, or_vectors, summarize_parallel
from graphdigest.queries import sql
from graphdigest.sources.graphs import KG, TURNS, build_activity_graph, build_commerce_graph, build_content_graph

QUERIES, ORACLE = {}, {}


def query(oracle=None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle is not None:
            ORACLE[f.__name__] = oracle
        return f

    return add


TRIANGLE = pattern("(o:Order:F)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier),(s)-[supplies]->(p)")
CHAIN = pattern("(c:Customer:BUILDING)-[placed]->(o:Order:P),(o)-[filled_by]->(s:Supplier),(s)-[based_in]->(n:Nation),(n)-[part_of]->(r:Region:ASIA)")
STAR = pattern("(o:Order:P)-[contains]->(p:Part:ECONOMY),(o)-[contains]->(q:Part:SMALL),(o)-[filled_by]->(s:Supplier),(c:Customer:MACHINERY)-[placed]->(o)")
ABSENT = pattern("(r:Region:ASIA)-[part_of]->(n:Nation)")
FIXED = [TRIANGLE, CHAIN, STAR]
Q4 = pattern("(c:Customer:BUILDING)-[placed]->(o:Order:F),(o)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier),(s)-[supplies]->(p),(c)-[bought]->(p),(c)-[buys_from]->(s)")
Q5 = pattern("(c:Customer:BUILDING)-[placed]->(o:Order:F),(o)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier),(s)-[supplies]->(p),(c)-[bought]->(p),(c)-[buys_from]->(s),(c)-[located_in]->(n:Nation),(s)-[based_in]->(n)")
Q6 = pattern("(c:Customer:BUILDING)-[placed]->(o:Order:F),(o)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier),(s)-[supplies]->(p),(c)-[bought]->(p),(c)-[buys_from]->(s),(c)-[located_in]->(n:Nation),(s)-[based_in]->(n),(o)-[contains]->(p2:Part:ECONOMY),(s)-[supplies]->(p2)")
Q7 = pattern("(c:Customer:BUILDING)-[placed]->(o:Order:F),(o)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier),(s)-[supplies]->(p),(c)-[bought]->(p),(c)-[buys_from]->(s),(c)-[located_in]->(n:Nation),(s)-[based_in]->(n),(o)-[contains]->(p2:Part:ECONOMY),(s)-[supplies]->(p2),(o)-[contains]->(p3:Part:SMALL),(s)-[supplies]->(p3)")
Q8 = pattern("(c:Customer:BUILDING)-[placed]->(o:Order:F),(o)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier),(s)-[supplies]->(p),(c)-[bought]->(p),(c)-[buys_from]->(s),(c)-[located_in]->(n:Nation),(s)-[based_in]->(n),(o)-[contains]->(p2:Part:ECONOMY),(s)-[supplies]->(p2),(o)-[contains]->(p3:Part:SMALL),(s)-[supplies]->(p3),(c)-[placed]->(o2:Order:O),(o2)-[contains]->(p)")
Q8 = Pattern(tuple(x.split(":")[0] for x in Q8.nodes), Q8.edges)  # by type, as no customer has such orders by category
LADDER = {"q4": Q4, "q5": Q5, "q6": Q6, "q7": Q7, "q8": Q8}
TREE = pattern("(n:Nation)-[part_of]->(r:Region:ASIA),(c:Customer:BUILDING)-[located_in]->(n),(c)-[placed]->(o:Order:P),(o)-[contains]->(p:Part:PROMO)")

C, CL = sql.commerce(), sql.commerce(closure=True)


def commerce(spark, sf_dir, **options) -> KG:
    return build_commerce_graph(spark, sf_dir, **options)


@query(f"WITH {C} SELECT label, count(*) n FROM v GROUP BY label")
def kg_vertices(spark, sf_dir):
    return gs.label_counts(commerce(spark, sf_dir))


@query(f"WITH {C} SELECT elabel, count(*) n FROM e GROUP BY elabel")
def kg_edges(spark, sf_dir):
    return commerce(spark, sf_dir).edges.groupBy("elabel").agg(F.count("*").alias("n"))


@query(f"WITH {C} SELECT a.label src_label, elabel, b.label dst_label, count(*) n FROM e JOIN v a ON src = a.vid JOIN v b ON dst = b.vid GROUP BY ALL")
def kg_signature(spark, sf_dir):
    return gs.signature(commerce(spark, sf_dir))


@query(f"WITH {C} SELECT vid, (SELECT count(*) FROM e WHERE dst = vid) din, (SELECT count(*) FROM e WHERE src = vid) dout FROM v")
def kg_degree(spark, sf_dir):
    return gs.degrees(commerce(spark, sf_dir))


@query(f"WITH {C} SELECT degree, count(*) n FROM (SELECT (SELECT count(*) FROM e WHERE dst = vid) + (SELECT count(*) FROM e WHERE src = vid) degree FROM v) GROUP BY degree")
def kg_degree_hist(spark, sf_dir):
    return gs.degree_histogram(commerce(spark, sf_dir))


@query(f"""WITH RECURSIVE {C}, s AS (SELECT vid, 0 hops FROM v WHERE uri = 'Customer/1'),
h1 AS (SELECT DISTINCT dst vid FROM e WHERE src IN (SELECT vid FROM s)), h2 AS (SELECT DISTINCT dst vid FROM e WHERE src IN (SELECT vid FROM h1))
SELECT uri, hops FROM (SELECT vid, min(hops) hops FROM (SELECT vid, 0 hops FROM s UNION ALL SELECT vid, 1 FROM h1 UNION ALL SELECT vid, 2 FROM h2) GROUP BY vid) JOIN v USING (vid)""")
def kg_neighbourhood(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    return gs.khop(kg, kg.vertices.where("uri = 'Customer/1'").select("vid"), 2, "out").join(kg.vertices, "vid").select("uri", "hops")


@query("""WITH RECURSIVE ed AS (SELECT 'c' || user_id a, 'e' || event_id b FROM events
  UNION SELECT 'e' || event_id, 'e' || nxt FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) nxt FROM events) WHERE nxt IS NOT NULL),
lk AS (SELECT a, b FROM ed UNION SELECT b, a FROM ed),
reach(root, v) AS (SELECT DISTINCT a, a FROM ed WHERE a LIKE 'c%' UNION SELECT root, b FROM reach JOIN lk ON v = a),
c AS (SELECT v, min(root) root FROM reach GROUP BY v) SELECT members, count(*) n FROM (SELECT root, count(*) members FROM c GROUP BY root) GROUP BY members""")
def kg_components(spark, sf_dir):
    """Sizes of the components of the activity graph (a customer and their events), isolated customers left out."""
    edges = build_activity_graph(spark, sf_dir).edges
    sizes = connected_components(edges, "src", "dst").groupBy("component").agg(F.count("*").alias("members"))
    return sizes.groupBy("members").agg(F.count("*").alias("n"))


@query(f"WITH {C}, k AS (SELECT vid FROM v WHERE label IN ('Order:F', 'Supplier', 'Part:PROMO')) SELECT elabel, count(*) n FROM e WHERE src IN (SELECT vid FROM k) AND dst IN (SELECT vid FROM k) GROUP BY elabel")
def kg_induced_nodes(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    part = gs.induced_by_nodes(kg, kg.vertices.where("label IN ('Order:F', 'Supplier', 'Part:PROMO')").select("vid"))
    return part.edges.groupBy("elabel").agg(F.count("*").alias("n"))


@query(f"WITH {C}, k AS (SELECT * FROM e WHERE elabel = 'supplies') SELECT label, count(*) n FROM v WHERE vid IN (SELECT src FROM k UNION SELECT dst FROM k) GROUP BY label")
def kg_induced_edges(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    return gs.label_counts(gs.induced_by_edges(kg, kg.edges.where("elabel = 'supplies'")))


@query(f"""WITH {sql.commerce('type')}, l AS (SELECT a.label s, elabel x, b.label t, src, dst FROM e JOIN v a ON src = a.vid JOIN v b ON dst = b.vid)
SELECT s || '/' || x || '/' || t path, count(*) n FROM l GROUP BY 1
UNION ALL SELECT l.s || '/' || l.x || '/' || l.t || '/' || r.x || '/' || r.t, count(*) FROM l JOIN l r ON l.dst = r.src GROUP BY 1""")
def kg_path_labels(spark, sf_dir):
    return gs.path_labels(commerce(spark, sf_dir, granularity="type"), 2)


@query(f"WITH {C} SELECT count(*) n FROM e a JOIN e b ON a.src = b.src AND b.elabel = 'filled_by' JOIN e c ON c.src = b.dst AND c.dst = a.dst AND c.elabel = 'supplies' WHERE a.elabel = 'contains'")
def kg_triangles(spark, sf_dir):
    return gs.triangles(commerce(spark, sf_dir), "contains", "filled_by", "supplies").agg(F.count("*").alias("n"))


@query()
def kg_core(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    return gs.core_numbers(kg, 12).join(kg.vertices, "vid").groupBy("label").agg(F.count("*").alias("n"))


_LABELLED = """d AS (SELECT DISTINCT doc_id k, 'Document:' || lang l FROM documents), p AS (SELECT DISTINCT page_id k, 'Page:' || regexp_extract(url, '://[^/]*/([a-z]{2})/', 1) l FROM pages),
t AS (SELECT DISTINCT conv_id, turn, 'Turn:' || role l FROM conversations),
u AS (SELECT conv_id, turn, lag(turn) OVER (PARTITION BY conv_id ORDER BY turn) before FROM (SELECT DISTINCT conv_id, turn FROM conversations)),
x AS (
  SELECT DISTINCT a.l src_label, 'same_text_as' elabel, b.l dst_label, f.first::VARCHAR s, o.doc_id::VARCHAR t FROM documents o JOIN (SELECT text, min(doc_id) AS first FROM documents GROUP BY text) f ON o.text = f.text AND o.doc_id <> f.first JOIN d a ON a.k = f.first JOIN d b ON b.k = o.doc_id
  UNION SELECT l, 'published_by', 'Source', doc_id::VARCHAR, source FROM documents JOIN d ON k = doc_id WHERE source IS NOT NULL
  UNION SELECT l, 'rated', 'Quality', doc_id::VARCHAR, quality::VARCHAR FROM labels JOIN d ON k = doc_id WHERE quality IS NOT NULL
  UNION SELECT l, 'flagged', 'Toxic', doc_id::VARCHAR, toxic::VARCHAR FROM labels JOIN d ON k = doc_id WHERE toxic IS NOT NULL
  UNION SELECT l, 'quotes', 'BenchItem', doc_id::VARCHAR, item_id::VARCHAR FROM documents o JOIN d ON k = doc_id JOIN benchmark i ON i.text <> '' AND contains(o.text, i.text)
  UNION SELECT l, 'hosted_on', 'Host', page_id::VARCHAR, regexp_extract(url, '://([^/?#:@]+)', 1) FROM pages JOIN p ON k = page_id
  UNION SELECT l, 'links_to', 'LinkTarget', page_id::VARCHAR, h FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) h FROM pages) JOIN p ON k = page_id
  UNION SELECT l, 'in_conversation', 'Conversation', conv_id || '/' || turn, conv_id::VARCHAR FROM t
  UNION SELECT a.l, 'replies_to', b.l, u.conv_id || '/' || u.turn, u.before::VARCHAR FROM u JOIN t a USING (conv_id, turn) JOIN t b ON b.conv_id = u.conv_id AND b.turn = u.before)"""


@query(f"WITH {_LABELLED} SELECT src_label, elabel, dst_label, count(*) n FROM x GROUP BY ALL")
def kg_content(spark, sf_dir):
    return gs.signature(build_content_graph(spark, sf_dir).persisted())


@query(f"""WITH {C}, c AS (SELECT label, row_number() OVER (ORDER BY count(*) DESC, label) r FROM v GROUP BY label), k AS (SELECT vid, label FROM v WHERE label NOT IN (SELECT label FROM c WHERE r <= 2))
SELECT elabel, count(*) n FROM e WHERE src IN (SELECT vid FROM k) AND dst IN (SELECT vid FROM k) GROUP BY elabel""")
def label_filter(spark, sf_dir):
    return gs.drop_frequent_labels(commerce(spark, sf_dir), 0.1).edges.groupBy("elabel").agg(F.count("*").alias("n"))


def _members(spark, sf_dir, p, d, semantics="independent", label_map=None):
    kg = commerce(spark, sf_dir)
    ps = matching.PatternSet.of(spark, [p])
    return matching.hop_match(kg, ps, d, semantics, label_map=label_map).join(kg.vertices, "vid").select("u", "uri")


def _members_sql(p, d, semantics="independent", accepted=None):
    return f"WITH {C}, {sql.matches(p, d, semantics, accepted=accepted)} SELECT u, uri FROM m JOIN v USING (vid)"


@query(_members_sql(TRIANGLE, 0))
def match_label(spark, sf_dir):
    return _members(spark, sf_dir, TRIANGLE, 0)


@query(_members_sql(TRIANGLE, 1))
def match_d1_triangle(spark, sf_dir):
    return _members(spark, sf_dir, TRIANGLE, 1)


@query(_members_sql(CHAIN, 2))
def match_d2_chain(spark, sf_dir):
    return _members(spark, sf_dir, CHAIN, 2)


@query(_members_sql(CHAIN, 3))
def match_d3_chain(spark, sf_dir):
    return _members(spark, sf_dir, CHAIN, 3)


@query(_members_sql(CHAIN, 2, "sequential"))
def match_seq_chain(spark, sf_dir):
    return _members(spark, sf_dir, CHAIN, 2, "sequential")


@query(_members_sql(CHAIN, 2, "coupled"))
def match_coupled_chain(spark, sf_dir):
    return _members(spark, sf_dir, CHAIN, 2, "coupled")


@query(_members_sql(STAR, 8, "fixpoint"))
def match_fix_star(spark, sf_dir):
    return _members(spark, sf_dir, STAR, 1, "fixpoint")


ACCEPTED = {"Order:F": ["Order:F", "Order:P"], "Part:PROMO": ["Part:PROMO"], "Supplier": ["Supplier"]}


@query(_members_sql(TRIANGLE, 1, accepted=ACCEPTED))
def match_label_map(spark, sf_dir):
    rows = spark.createDataFrame([(a, b) for a, bs in ACCEPTED.items() for b in bs], "label string, accepted string")
    return _members(spark, sf_dir, TRIANGLE, 1, label_map=rows)


@query(f"WITH {C}, {sql.matches(TRIANGLE, 1, name='m')}, {sql.matches(ABSENT, 1, name='k')} SELECT 0 pid, (SELECT count(DISTINCT u) FROM m) = 3 is_digest UNION ALL SELECT 1, (SELECT count(DISTINCT u) FROM k) = 2")
def verify_fixed(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    ps = matching.PatternSet.of(spark, [TRIANGLE, ABSENT])
    return matching.verify_patterns(ps, matching.hop_match(kg, ps, 1))


@query(f"WITH {C}, {sql.matches(TRIANGLE, 1)}, {sql.base(TRIANGLE)} SELECT a.uri src_uri, elabel, b.uri dst_uri FROM be JOIN v a ON src = a.vid JOIN v b ON dst = b.vid")
def base_graph_triangle(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    ps = matching.PatternSet.of(spark, [TRIANGLE])
    edges = matching.base_edges(kg, ps, matching.hop_match(kg, ps, 1))
    names = kg.vertices.select("vid", "uri")
    return edges.join(names.withColumnsRenamed({"vid": "a", "uri": "src_uri"}), F.col("src") == F.col("a")).join(names.withColumnsRenamed({"vid": "b", "uri": "dst_uri"}), F.col("dst") == F.col("b")).select("src_uri", "elabel", "dst_uri")


_ALL = ", ".join(f"{sql.matches(p, 1, name=f'm{i}')}, {sql.base(p, f'm{i}', f'b{i}')}" for i, p in enumerate(FIXED))
_D = "d AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {i} pid, {p.size} size, (SELECT count(*) FROM b{i}n) base_n, (SELECT count(*) FROM b{i}e) base_e" for i, p in enumerate(FIXED)) + "), g AS MATERIALIZED (SELECT (SELECT count(*) FROM v) + (SELECT count(*) FROM e) n)"
_I = "i AS MATERIALIZED (SELECT pid, base_n + base_e base_size, (base_n + base_e) / n supp, size / 11 * ((base_n + base_e) / n) info FROM d, g WHERE base_n > 0)"
_P = "p AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {a} a, {b} b, (SELECT count(*) FROM b{a}n WHERE vid IN (SELECT vid FROM b{b}n)) n, (SELECT count(*) FROM b{a}n) + (SELECT count(*) FROM b{b}n) t" for a in range(3) for b in range(a + 1, 3)) + "), x AS MATERIALIZED (SELECT a, b, n::DOUBLE AS \"inter\", (t - n)::DOUBLE uni, 1 - n / (t - n) diff FROM p)"


def _fixed(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    ps = matching.PatternSet.of(spark, FIXED)
    matches = matching.hop_match(kg, ps, 1)
    return kg, ps, matches


@query(f"WITH {C}, {_ALL}, {_D}, {_I} SELECT pid, base_size, round(supp, 9) supp FROM i")
def support_fixed(spark, sf_dir):
    kg, ps, m = _fixed(spark, sf_dir)
    return matching.measure(kg, ps, m, 11).select("pid", "base_size", F.round("supp", 9).alias("supp"))


@query(f"WITH {C}, {_ALL}, {_D}, {_I} SELECT pid, round(info, 9) info FROM i")
def informativeness_fixed(spark, sf_dir):
    kg, ps, m = _fixed(spark, sf_dir)
    return matching.measure(kg, ps, m, 11).select("pid", F.round("info", 9).alias("info"))


def _distances(spark, sf_dir, mode):
    _, _, m = _fixed(spark, sf_dir)
    return scores.digest_distance(matching.base_nodes(m), mode).withColumn("diff", F.round("diff", 9))


_X = f"WITH {C}, {_ALL}, {_P} SELECT a, b, \"inter\", uni, round(diff, 9) diff FROM x"


@query(_X)
def distance_fixed(spark, sf_dir):
    return _distances(spark, sf_dir, "exact")


@query(_X)
def distance_bitmap(spark, sf_dir):
    return _distances(spark, sf_dir, "bitmap")


@query()
def distance_theta(spark, sf_dir):
    return _distances(spark, sf_dir, "theta")


_W = _P.replace("SELECT count(*) FROM", "SELECT coalesce(sum(CASE WHEN label = 'Supplier' THEN 5 ELSE 1 END), 0) FROM v JOIN").replace("n WHERE vid", "n USING (vid) WHERE vid").replace("n) +", "n USING (vid)) +").replace("n) t", "n USING (vid)) t")


@query(f"WITH {C}, {_ALL}, {_W} SELECT a, b, \"inter\", uni, round(diff, 9) diff FROM x")
def distance_weighted(spark, sf_dir):
    kg, _, m = _fixed(spark, sf_dir)
    weights = kg.vertices.select("vid", F.when(F.col("label") == "Supplier", 5.0).otherwise(1.0).alias("w"))
    return scores.digest_distance(matching.base_nodes(m), weights=weights).withColumn("diff", F.round("diff", 9))


_F = "f AS MATERIALIZED (SELECT a, b, 0.5 * (u.info + w.info) + 0.5 * diff fprime FROM x JOIN i u ON a = u.pid JOIN i w ON b = w.pid)"


@query(f"WITH {C}, {_ALL}, {_D}, {_I}, {_P}, {_F} SELECT a, b, round(fprime, 9) fprime FROM f")
def pair_quality_fixed(spark, sf_dir):
    kg, ps, m = _fixed(spark, sf_dir)
    out = scores.pair_quality(matching.measure(kg, ps, m, 11), scores.digest_distance(matching.base_nodes(m)), 0.5)
    return out.select("a", "b", F.round("fprime", 9).alias("fprime"))


@query(f"WITH {C}, {_ALL}, {_D}, {_I}, {_P} SELECT 0 sid, 3 card, round(0.5 * (SELECT sum(info) FROM i) + 0.5 * (SELECT sum(diff) FROM x) / 2, 9) quality UNION ALL SELECT 1, 1, round(0.5 * (SELECT info FROM i WHERE pid = 2), 9)")
def quality_fixed(spark, sf_dir):
    kg, ps, m = _fixed(spark, sf_dir)
    members = spark.createDataFrame([(0, 0), (0, 1), (0, 2), (1, 2)], "sid int, pid int")
    out = scores.set_quality(matching.measure(kg, ps, m, 11), scores.digest_distance(matching.base_nodes(m)), members, 0.5)
    return out.select("sid", "card", F.round("quality", 9).alias("quality"))


@query(f"WITH {C}, {_ALL}, {_D}, {_I}, {_P}, {_F} SELECT unnest([a, b]) pid FROM (SELECT a, b FROM f ORDER BY fprime DESC, a, b LIMIT 1)")
def topk_pair(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    mined = summarize.Fixed(FIXED).measure(kg, 1, 11)
    chosen = summarize.pick_diverse(summarize.score(mined, 0.5), 2)
    return spark.createDataFrame([(p,) for p in chosen], "pid int")


@query(f"WITH {C} SELECT DISTINCT a.label || '-' || elabel || '>' || b.label code FROM e JOIN v a ON src = a.vid JOIN v b ON dst = b.vid")
def grow_level1(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    edges = lattice.read_signature(kg)
    grown = {p for a in {x for s in edges for x in (s[0], s[2])} for p in lattice.grow_candidates(summarize.Pattern((a,)), edges, 3)}
    return spark.createDataFrame(sorted({(f"{p.nodes[a]}-{e}>{p.nodes[b]}",) for p in grown for a, e, b in p.edges}), "code string")


def _mined(spark, sf_dir, b_p, **options):
    kg = commerce(spark, sf_dir, granularity="type").persisted()
    mined = lattice.mine_digests(kg, 1, b_p, **options)
    kg.vertices.unpersist()
    kg.edges.unpersist()
    return lattice.digest_frame(kg, mined).select("code", "base_size", F.round("supp", 9).alias("supp"))


_T = sql.commerce("type")
_ONE = f"""l AS MATERIALIZED (SELECT a.label s, elabel x, b.label t, src, dst FROM e JOIN v a ON src = a.vid JOIN v b ON dst = b.vid), g AS (SELECT (SELECT count(*) FROM v) + (SELECT count(*) FROM e) n),
one AS (SELECT s, x, t, count(DISTINCT src) + count(DISTINCT dst) + count(*) base_size, least(s, t) lo, greatest(s, t) hi FROM l GROUP BY s, x, t)"""


@query(f"WITH {_T}, {_ONE} SELECT lo || '|' || hi || '#' || CASE WHEN s = lo THEN '0-' || x || '>1' ELSE '1-' || x || '>0' END code, base_size, round(base_size / n, 9) supp FROM one, g")
def mine_size3(spark, sf_dir):
    return _mined(spark, sf_dir, 3)


#: The schema of the commerce graph by types, and its patterns of one and two edges. Two edges out of (or into) one node
#: to (or from) nodes of one label reduce to one edge, so that the two differ in their labels.
SCHEMA = (("Customer", "located_in", "Nation"), ("Supplier", "based_in", "Nation"), ("Nation", "part_of", "Region"), ("Customer", "placed", "Order"), ("Order", "contains", "Part"), ("Order", "filled_by", "Supplier"), ("Supplier", "supplies", "Part"))
ONES = [pattern(f"(a:{a})-[{e}]->(b:{b})") for a, e, b in SCHEMA]
TWOS = [pattern(f"(n{x[0]}:{x[0]})-[{x[1]}]->(n{x[2]}:{x[2]}),(n{y[0]}:{y[0]})-[{y[1]}]->(n{y[2]}:{y[2]})") for i, x in enumerate(SCHEMA) for y in SCHEMA[i + 1 :] if {x[0], x[2]} & {y[0], y[2]}]


def _measured_sql(patterns, b_p, d=1, granularity="type"):
    """SQL of d(pid, code, base_n, base_size, supp, info) of given patterns, and of their base nodes b<pid>n."""
    steps = ", ".join(f"{sql.matches(p, d, name=f'm{i}')}, {sql.base(p, f'm{i}', f'b{i}')}" for i, p in enumerate(patterns))
    rows = " UNION ALL ".join(f"SELECT {i} pid, '{canonical_code(p)}' code, {p.size} size, (SELECT count(*) FROM b{i}n) base_n, (SELECT count(*) FROM b{i}e) base_e, (SELECT count(DISTINCT u) FROM m{i}) = {len(p.nodes)} ok" for i, p in enumerate(patterns))
    return f"{sql.commerce(granularity)}, {steps}, r AS MATERIALIZED ({rows}), g AS (SELECT (SELECT count(*) FROM v) + (SELECT count(*) FROM e) n), d AS MATERIALIZED (SELECT pid, code, base_n, base_n + base_e base_size, (base_n + base_e) / n supp, size / {b_p} * ((base_n + base_e) / n) info FROM r, g WHERE ok)"


@query(f"WITH {_measured_sql(ONES + TWOS, 5)} SELECT code, base_size, round(supp, 9) supp FROM d")
def mine_size5(spark, sf_dir):
    return _mined(spark, sf_dir, 5, allow_loops=False)


@query(f"WITH {_measured_sql(ONES + TWOS, 5)} SELECT code, base_size, round(supp, 9) supp FROM d")
def mine_size5_vertices(spark, sf_dir):
    """The same without the graph of classes: every vertex is matched."""
    return _mined(spark, sf_dir, 5, allow_loops=False, classes=False)


_COMMON = " UNION ALL ".join(f"SELECT {a} a, {b} b, (SELECT count(*) FROM b{a}n WHERE vid IN (SELECT vid FROM b{b}n)) n, (SELECT count(*) FROM b{a}n) + (SELECT count(*) FROM b{b}n) t" for a in range(len(ONES)) for b in range(a + 1, len(ONES)))
_BEST = f"WITH {_measured_sql(ONES, 3)}, c AS MATERIALIZED ({_COMMON}), f AS MATERIALIZED (SELECT x.code a, y.code b, 0.5 * (x.info + y.info) + 0.5 * (1 - c.n / (t - c.n)) fprime FROM c JOIN d x ON x.pid = c.a JOIN d y ON y.pid = c.b) SELECT unnest([a, b]) code, round(fprime, 9) quality FROM (SELECT least(a, b) a, greatest(a, b) b, fprime FROM f ORDER BY round(fprime, 12) DESC LIMIT 1)"


@query(_BEST)
def summarize_pair(spark, sf_dir):
    """The batch summarizer for k = 2 and one-edge digests; its pair is the best of all."""
    kg = commerce(spark, sf_dir, granularity="type")
    s = summarize.summarize_batch(kg, 2, 1, 3)
    return spark.createDataFrame([(x.code, round(s.quality, 9)) for x in s.chosen], "code string, quality double")


@query(_BEST)
def summarize_pair_anytime(spark, sf_dir):
    kg = commerce(spark, sf_dir, granularity="type")
    run = summarize.digest_stream(kg, 1, 3)
    chooser, codes = summarize.Ranked(2, 1, summarize.Scores(alpha=0.5)), {}

    def told():
        for new, mined in run:
            codes.update((x.pid, x.code) for x in new)
            yield new, mined

    last = list(summarize.summarize_stream(told(), chooser, spark=spark))[-1]
    return spark.createDataFrame([(codes[p], round(last.quality, 9)) for p in last.chosen], "code string, quality double")


@query(_BEST)
def summarize_pair_parallel(spark, sf_dir):
    """The parallel summarizer over four workers for the same task."""
    kg = commerce(spark, sf_dir, granularity="type").persisted()
    s = summarize_parallel(kg, 2, 1, 3, n=4, partitioner="hash")
    return spark.createDataFrame([(s.digests[p].code, round(s.quality, 9)) for p in s.chosen], "code string, quality double")


@query()
def mine_nonreduced(spark, sf_dir):
    return _mined(spark, sf_dir, 4, reduce=False, allow_loops=False)


@query()
def mine_maximal(spark, sf_dir):
    return _mined(spark, sf_dir, 5, scope="maximal", theta=0.005)


def _grain(p):
    return "category" if any(":" in x for x in p.nodes) else "type"


def _counted(spark, sf_dir, p):
    kg = commerce(spark, sf_dir, closure=True, granularity=_grain(p))
    rows = emb.find_embeddings(kg, p)
    return rows.agg(F.count("*").alias("n"), *[F.countDistinct(f"m_{u}").alias(f"d_{u}") for u in range(len(p.nodes))])


def _counted_sql(p):
    return f"WITH {sql.commerce(_grain(p), closure=True)}, {sql.embeddings(p)} SELECT count(*) n, {', '.join(f'count(DISTINCT m_{u}) d_{u}' for u in range(len(p.nodes)))} FROM q"


for _name, _p in {"iso_star": STAR, "iso_tree": TREE, **{f"w_query_{k}": p for k, p in LADDER.items()}}.items():
    QUERIES[_name] = lambda spark, sf_dir, p=_p: _counted(spark, sf_dir, p)
    ORACLE[_name] = _counted_sql(_p)

VIEW_PATTERNS = [pattern("(o:Order:F)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier)"), pattern("(s:Supplier)-[supplies]->(p:Part:PROMO)"), pattern("(c:Customer:BUILDING)-[placed]->(o:Order:F)"), pattern("(s:Supplier)-[based_in]->(n:Nation)")]
ASKED = pattern("(c:Customer:BUILDING)-[placed]->(o:Order:F),(o)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier),(s)-[supplies]->(p)")


def _views(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    return kg, search.materialize(kg, summarize.Fixed(VIEW_PATTERNS).measure(kg, 1, 6), 1)


@query(f"WITH {C}, {sql.embeddings(ASKED)} SELECT count(*) n, count(DISTINCT m_0) d_0, count(DISTINCT m_1) d_1, count(DISTINCT m_2) d_2, count(DISTINCT m_3) d_3, true covered FROM q")
def search_covered(spark, sf_dir):
    kg, views = _views(spark, sf_dir)
    answer = search.search_with_views(kg, ASKED, views, 1)
    return answer.embeddings.agg(F.count("*").alias("n"), *[F.countDistinct(f"m_{u}").alias(f"d_{u}") for u in range(4)]).withColumn("covered", F.lit(answer.covered))


def _covered_sql(i, p):
    """Query edges, as bits, that a pattern's edges match onto, the query taken as a graph."""
    v = "v AS (SELECT * FROM (VALUES " + ", ".join(f"({u}, '{x}')" for u, x in enumerate(ASKED.nodes)) + ") t(vid, label))"
    e = "e AS (SELECT * FROM (VALUES " + ", ".join(f"({a}, '{x}', {b}, {1 << n})" for n, (a, x, b) in enumerate(ASKED.edges)) + ") t(src, elabel, dst, bit))"
    spans = " UNION ".join(f"SELECT bit FROM e WHERE elabel = '{x}' AND src IN (SELECT vid FROM m WHERE u = {a}) AND dst IN (SELECT vid FROM m WHERE u = {b})" for a, x, b in p.edges)
    return f"SELECT {i} pid, (WITH {v}, {e}, {sql.matches(p, 1)} SELECT CASE WHEN (SELECT count(DISTINCT u) FROM m) = {len(p.nodes)} THEN coalesce(sum(bit), 0) ELSE 0 END FROM ({spans})) AS mask"


_COVERED = f"WITH k AS MATERIALIZED ({' UNION ALL '.join(_covered_sql(i, p) for i, p in enumerate(VIEW_PATTERNS))}), {_measured_sql(VIEW_PATTERNS, 6, granularity='category')}"


@query(f"{_COVERED} SELECT pid, bit_count(mask::BIGINT)::INT edges, base_size FROM k JOIN d USING (pid)")
def coverage_fixed(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    mined = summarize.Fixed(VIEW_PATTERNS).measure(kg, 1, 6)
    return spark.createDataFrame([(p, len(x), mined.digests[p].base_size) for p, x in search.coverage(ASKED, mined.digests, 1).items()], "pid int, edges int, base_size long")


_SUBSETS = "s AS (SELECT i::BIGINT i, (SELECT bit_or(mask::BIGINT) FROM k WHERE (i::BIGINT >> pid) & 1 = 1) mask, (SELECT sum(base_size) FROM d WHERE (i::BIGINT >> pid) & 1 = 1) size FROM range(1, 16) t(i))"


@query(f"{_COVERED}, {_SUBSETS}, o AS (SELECT i FROM s WHERE size <= (SELECT 0.9 * max(size) FROM s) ORDER BY bit_count(mask) DESC, size LIMIT 1) SELECT pid FROM d, o WHERE (i >> pid) & 1 = 1")
def select_fixed(spark, sf_dir):
    """Views under a budget of nine tenths of all base sizes; for four views the guard reaches the optimum."""
    kg = commerce(spark, sf_dir)
    mined = summarize.Fixed(VIEW_PATTERNS).measure(kg, 1, 6)
    budget = int(0.9 * sum(x.base_size for x in mined.digests.values()))
    return spark.createDataFrame([(p,) for p in search.select_views(ASKED, mined.digests, 1, budget=budget, guard="enum3")], "pid int")


@query(f"WITH {C}, {sql.matches(TRIANGLE, 1)} SELECT 0 pid, count(DISTINCT vid) n FROM m")
def bits_or(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    ps = matching.PatternSet.of(spark, [TRIANGLE])
    vectors = or_vectors(bit_vectors(matching.hop_match(kg, ps, 1), partitioning.partition_hash(kg, 4)))
    return vectors.groupBy("pid").agg(F.sum(F.bitmap_count("bits")).alias("n"))


@query(f"""WITH {C}, a AS (SELECT vid, vid % 12 part FROM v), c AS (SELECT x.part p, x.part <> y.part cut FROM e JOIN a x ON src = x.vid JOIN a y ON dst = y.vid)
SELECT part::INT part, (SELECT count(*) FROM a k WHERE k.part = t.part) vertices, (SELECT count(*) FROM c WHERE p = t.part) edges, (SELECT count(*) FROM c WHERE p = t.part AND cut) cut FROM (SELECT DISTINCT part FROM a) t""")
def partition_hash(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    return partitioning.load_report(kg, partitioning.partition_hash(kg, 12))


def _partitioned(kg, assignment, n):
    report = partitioning.load_report(kg, assignment)
    largest = F.max("vertices") <= 1.5 * F.sum("vertices") / n
    return report.agg(F.sum("vertices").alias("vertices"), F.sum("edges").alias("edges"), F.count("*").cast("int").alias("parts"), largest.alias("balanced"))


@query(f"WITH {C} SELECT (SELECT count(*) FROM v) vertices, (SELECT count(*) FROM e) edges, 4 parts, true balanced")
def partition_ldg(spark, sf_dir):
    """What any partition into four has to hold: all vertices and edges, four parts, none far above its share."""
    kg = commerce(spark, sf_dir).persisted()
    return _partitioned(kg, partitioning.partition_ldg(kg, 4), 4)


@query(f"WITH {C} SELECT (SELECT count(*) FROM v) vertices, (SELECT count(*) FROM e) edges, 4 parts, true balanced")
def partition_multilevel(spark, sf_dir):
    """What any partition into four has to hold: all vertices and edges, four parts, none far above its share."""
    kg = commerce(spark, sf_dir).persisted()
    return _partitioned(kg, partitioning.partition_multilevel(kg, 4), 4)


@query(f"""WITH {C}, a AS (SELECT vid, vid % 12 part FROM v), x AS (SELECT src, dst, p.part p, q.part q FROM e JOIN a p ON src = p.vid JOIN a q ON dst = q.vid),
b AS (SELECT vid, part, count(*) degree, bool_or(cut) cut FROM (SELECT src vid, p part, p <> q cut FROM x UNION ALL SELECT dst, q, p <> q FROM x) GROUP BY ALL)
SELECT round(stddev_pop(coalesce(top, 0)), 6) skewness FROM range(12) r(i) LEFT JOIN (SELECT part, max(degree) top FROM b WHERE cut GROUP BY part) t ON i = part""")
def w_skewness(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    return partitioning.partition_skewness(kg, partitioning.partition_hash(kg, 12), 12).select(F.round("skewness", 6).alias("skewness"))


@query(f"WITH {C}, {sql.matches(TRIANGLE, 1)}, s AS (SELECT vid % 4 part, count(*) c FROM m GROUP BY 1) SELECT i::INT part, round(abs(1 - 4 * coalesce(c, 0) / (SELECT sum(c) FROM s)), 9) skew FROM range(4) r(i) LEFT JOIN s ON i = part")
def runtime_skew(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    ps = matching.PatternSet.of(spark, [TRIANGLE])
    sizes = {r["p"]: r["c"] for r in matching.hop_match(kg, ps, 1).groupBy(F.pmod("vid", F.lit(4)).cast("int").alias("p")).agg(F.count("*").alias("c")).collect()}
    return spark.createDataFrame([(p, round(x, 9)) for p, x in partitioning.runtime_skewness(sizes, 4).items()], "part int, skew double")


def _items_sql(p, name):
    nodes = " UNION ".join(f"SELECT m_{u}::VARCHAR item FROM {name}" for u in range(len(p.nodes)))
    return nodes + " UNION " + " UNION ".join(f"SELECT m_{a} || '>{x}>' || m_{b} FROM {name}" for a, x, b in p.edges)


_PART = pattern("(o:Order:F)-[contains]->(p:Part:PROMO),(o)-[filled_by]->(s:Supplier)")


@query(f"WITH {C}, {sql.embeddings(TRIANGLE)}, {sql.embeddings(_PART, 'w')}, x AS MATERIALIZED ({_items_sql(_PART, 'w')}), y AS MATERIALIZED ({_items_sql(TRIANGLE, 'q')}) SELECT (SELECT count(*) FROM x) n_found, (SELECT count(*) FROM y) n_exact, (SELECT count(*) FROM x JOIN y USING (item)) n_both, (SELECT count(*) FROM x JOIN y USING (item)) / (SELECT count(*) FROM (SELECT item FROM x UNION SELECT item FROM y)) accuracy")
def accuracy_fixed(spark, sf_dir):
    """How near the answers of a part of a query come to those of the query."""
    kg = commerce(spark, sf_dir)
    found, exact = (emb.answer_items(emb.find_embeddings(kg, p), p) for p in (_PART, TRIANGLE))
    return emb.answer_accuracy(found, exact)


_TOKENS = " UNION ALL ".join(f"SELECT '{kind}' kind, {key} k, unnest(list_distinct(regexp_split_to_array(lower({column}), '[^\\p{{L}}\\p{{N}}]+'))) tok FROM {table}" for table, kind, key, column in (("part", "Part", "p_partkey", "p_name"), ("part", "Part", "p_partkey", "p_type"), ("nation", "Nation", "n_nationkey", "n_name"), ("region", "Region", "r_regionkey", "r_name"), ("customer", "Customer", "c_custkey", "c_mktsegment"), ("benchmark", "BenchItem", "item_id", "text"), ("documents", "Document", "doc_id", "text"), ("conversations", "Turn", f"conv_id * {TURNS} + turn", "text")))


@query(f"WITH t AS (SELECT DISTINCT kind, k, tok FROM ({_TOKENS}) WHERE tok <> '') SELECT tok AS token, count(DISTINCT kind) n_types, count(*) n_entities FROM t GROUP BY tok HAVING count(DISTINCT kind) > 1")
def keyword_types(spark, sf_dir):
    return keywords.keyword_types(spark, sf_dir)


CROSS = pattern("(c:Customer:BUILDING)-[located_in]->(n:Nation),(s:Supplier)-[based_in]->(n),(s)-[supplies]->(p:Part:PROMO)")


@query(f"WITH {C}, {sql.embeddings(CROSS)} SELECT count(*) n, count(DISTINCT m_0) customers, count(DISTINCT m_2) suppliers FROM q")
def cross_merge(spark, sf_dir):
    kg = commerce(spark, sf_dir)
    sales = {"located_in", "placed", "part_of"}
    a = KG(kg.vertices.where("label LIKE 'Customer%' OR label LIKE 'Order%' OR label LIKE 'Nation%'"), kg.edges.where(F.col("elabel").isin(*sales)))
    b = KG(kg.vertices.where("label LIKE 'Part%' OR label LIKE 'Supplier%' OR label LIKE 'Nation%'"), kg.edges.where(~F.col("elabel").isin(*sales)))
    rows = search_cross([a, b], CROSS, [sales, {"based_in", "supplies"}])
    return rows.agg(F.count("*").alias("n"), F.countDistinct("u_0").alias("customers"), F.countDistinct("u_2").alias("suppliers"))


def flagship(spark, sf_dir, k: int = 4, b_p: int = 5, theta: float = 0.005):
    """The batch summarizer: the k digests that together tell most about the commerce graph."""
    kg = commerce(spark, sf_dir, granularity="type").persisted()
    return summarize.summarize_batch(kg, k, 1, b_p, theta=theta, allow_loops=False).frame(kg)


@query()
def summarize_batch(spark, sf_dir):
    return flagship(spark, sf_dir)


@query()
def gen_queries(spark, sf_dir):
    kg = commerce(spark, sf_dir, closure=True)
    rows = [(shape, policy, canonical_code(q)) for shape, size in (("star", (4, 3)), ("tree", (5, 4)), ("cyclic", (4, 5))) for policy in ("frequent", "diversified", "mixed") for q in generate_queries(kg, 5, size, shape, policy)]
    return spark.createDataFrame(rows, "shape string, policy string, code string")


@query(f"WITH {_T}, {_ONE.replace('GROUP BY s, x, t', 'GROUP BY s, x, t HAVING least(count(DISTINCT src), count(DISTINCT dst)) >= 5')} SELECT lo || '|' || hi || '#' || CASE WHEN s = lo THEN '0-' || x || '>1' ELSE '1-' || x || '>0' END code, base_size, round(base_size / n, 9) supp FROM one, g")
def mine_frequent_size3(spark, sf_dir):
    kg = commerce(spark, sf_dir, granularity="type").persisted()
    mined, _ = mine_frequent_subgraphs(kg, 5, 3)
    return lattice.digest_frame(kg, mined).select("code", "base_size", F.round("supp", 9).alias("supp"))


@query()
def mine_frequent(spark, sf_dir):
    kg = commerce(spark, sf_dir, granularity="type").persisted()
    mined, _ = mine_frequent_subgraphs(kg, 5, 4)
    return lattice.digest_frame(kg, mined).select("code", "base_size", F.round("supp", 9).alias("supp"))


_FACT = f"WITH {C}, t AS (SELECT e.src, e.dst FROM e JOIN v a ON src = a.vid JOIN v b ON dst = b.vid WHERE elabel = 'contains' AND a.label = 'Order:F' AND b.label = 'Part:PROMO')"


@query(f"{_FACT} SELECT (src * 31 + dst) % 10 < 8 train, count(*) n FROM t GROUP BY ALL")
def fact_split(spark, sf_dir):
    return facts.make_facts(commerce(spark, sf_dir), "Order:F", "contains", "Part:PROMO").where("y = 1").groupBy("train").agg(F.count("*").alias("n"))


@query(f"{_FACT}, w AS (SELECT DISTINCT t.src, t.dst FROM t JOIN e x ON x.src = t.src AND x.elabel = 'filled_by' JOIN e y ON y.src = x.dst AND y.dst = t.dst AND y.elabel = 'supplies') SELECT count(*) n FROM w")
def fact_features(spark, sf_dir):
    """Facts that have the path filled_by, supplies between their ends."""
    kg = commerce(spark, sf_dir)
    rows = facts.make_facts(kg, "Order:F", "contains", "Part:PROMO").where("y = 1")
    found = facts.LocalPathModel(2).features(kg, rows, "contains")
    return found.where("feature = '+filled_by+supplies'").agg(F.countDistinct("src", "dst").alias("n"))


@query()
def w_facts(spark, sf_dir):
    """The three fact-checking models on the twenty most frequent triple patterns of the graph with value nodes: scores
    of each pattern, and their means (pattern null)."""
    kg = commerce(spark, sf_dir, values=True).persisted()
    triples = [(r["src_label"], r["elabel"], r["dst_label"]) for r in gs.signature(kg).orderBy(F.desc("n"), "src_label", "elabel", "dst_label").limit(20).collect()]
    rows = facts.make_all_facts(kg, triples)
    graph = facts.without_test_facts(kg, rows).persisted()
    walks = facts.PathWalkModel(2)  # its walks are those of the digests' model too
    walks.walked = durable(walks.features(graph, rows))
    digests = facts.DigestModel(2, k=6, b_p=5, walked=walks.walked).learn_all(graph, rows, triples)
    out = []
    for model in (walks, facts.LocalPathModel(2), digests):
        scored = model.evaluate(graph, rows).collect()
        each = [(*(r[c] for c in ("accuracy", "precision", "recall", "f1")),) for r in scored]
        name = type(model).__name__
        out += [(name, "{} {} {}".format(*triples[r["rel"]]), *x) for r, x in zip(scored, each)] + [(name, None, *(sum(c) / len(each) for c in zip(*each)))]
    return spark.createDataFrame(out, "model string, pattern string, accuracy double, precision double, recall double, f1 double")


_VARY = " UNION ALL ".join(f"SELECT {d} d, u, count(*) n FROM (WITH {sql.matches(CHAIN, d)} SELECT u, vid FROM m) GROUP BY u" for d in (1, 2, 3))


@query(f"WITH {C} SELECT d::INT d, u::INT u, n FROM ({_VARY})")
def w_vary_d(spark, sf_dir):
    """Members of each node of one fixed pattern by number of hops."""
    kg = commerce(spark, sf_dir).persisted()
    ps = matching.PatternSet.of(spark, [CHAIN])
    counts = [matching.hop_match(kg, ps, d).groupBy("u").agg(F.count("*").alias("n")).select(F.lit(d).alias("d"), "u", "n") for d in (1, 2, 3)]
    return counts[0].unionByName(counts[1]).unionByName(counts[2])
