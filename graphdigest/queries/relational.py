"""Registered queries of the relational operators around the graph methods."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from graphdigest.operators import relational as ops
from graphdigest.plans.lineage import shared_path
from graphdigest.sources import files
from graphdigest.sources.graphs import load

QUERIES, ORACLE = {}, {}


def query(oracle=None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle is not None:
            ORACLE[f.__name__] = oracle
        return f

    return add


def _co(spark, sf_dir):
    return load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice")


_JOIN = "SELECT {cols} FROM customer {how} orders ON c_custkey = o_custkey"
for _how, _kind in {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN"}.items():
    QUERIES[f"join_{_how}"] = lambda spark, sf_dir, how=_how: ops.equi_join(*_co(spark, sf_dir), "c_custkey", "o_custkey", how).select("c_custkey", "c_mktsegment", "o_orderkey")
    ORACLE[f"join_{_how}"] = _JOIN.format(cols="c_custkey, c_mktsegment, o_orderkey", how=_kind)
for _how, _kind in {"semi": "IN", "anti": "NOT IN"}.items():
    # only some documents have labels, so both leave rows
    QUERIES[f"join_{_how}"] = lambda spark, sf_dir, how=_how: load(spark, sf_dir, "documents").select("doc_id").join(load(spark, sf_dir, "labels").select(F.col("doc_id").alias("k")), F.col("doc_id") == F.col("k"), f"left_{how}")
    ORACLE[f"join_{_how}"] = f"SELECT doc_id FROM documents WHERE doc_id {_kind} (SELECT doc_id FROM labels)"
for _hint in ("broadcast", "shuffle_hash", "merge", "shuffle_replicate_nl"):
    QUERIES[f"join_{_hint}"] = lambda spark, sf_dir, hint=_hint: ops.hinted(load(spark, sf_dir, "supplier"), load(spark, sf_dir, "nation"), "s_nationkey", "n_nationkey", hint).groupBy("n_name").agg(F.count("*").alias("n"))
    ORACLE[f"join_{_hint}"] = "SELECT n_name, count(*) n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name"


@query("SELECT a.r_name a, b.r_name b FROM region a, region b WHERE a.r_regionkey < b.r_regionkey")
def join_cross(spark, sf_dir):
    r = load(spark, sf_dir, "region")
    return r.select(F.col("r_name").alias("a"), F.col("r_regionkey").alias("x")).join(r.select(F.col("r_name").alias("b"), F.col("r_regionkey").alias("y")), F.col("x") < F.col("y")).select("a", "b")


@query("SELECT d.doc_id, l.toxic FROM documents d JOIN (SELECT nullif(doc_id, (SELECT min(doc_id) FROM labels)) k, toxic FROM labels) l ON nullif(d.doc_id, (SELECT max(doc_id) FROM documents)) IS NOT DISTINCT FROM l.k")
def join_nulleq_whole(spark, sf_dir):
    """Whole tables: the last document and the first label have a null key and so meet."""
    docs, labels = load(spark, sf_dir, "documents").select("doc_id"), load(spark, sf_dir, "labels").select("doc_id", "toxic")
    d = docs.crossJoin(F.broadcast(docs.agg(F.max("doc_id").alias("last")))).select("doc_id", F.nullif("doc_id", "last").alias("a"))
    e = labels.crossJoin(F.broadcast(labels.agg(F.min("doc_id").alias("first")))).select("toxic", F.nullif("doc_id", "first").alias("b"))
    return d.join(e, F.col("a").eqNullSafe(F.col("b"))).select("doc_id", "toxic")


QUERIES["join_nulleq"], ORACLE["join_nulleq"] = QUERIES["join_nulleq_whole"], ORACLE["join_nulleq_whole"]


@query("SELECT a.event_id click, b.event_id purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND epoch(b.ts) BETWEEN epoch(a.ts) AND epoch(a.ts) + 86400")
def join_interval(spark, sf_dir):
    """Purchases within a day after a click of the same user."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("t").alias("low"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "t")
    return a.join(b, (F.col("u") == F.col("user_id")) & F.col("t").between(F.col("low"), F.col("low") + 86400 * 10**6)).select("click", "purchase")


@query("SELECT p_partkey, w.lo FROM part JOIN (SELECT i * 300 lo, i * 300 + 450 hi FROM range(8) t(i)) w ON p_retailprice >= w.lo AND p_retailprice < w.hi")
def join_range(spark, sf_dir):
    windows = spark.range(8).select((F.col("id") * 300).alias("lo"), (F.col("id") * 300 + 450).alias("hi"))
    return ops.range_join(load(spark, sf_dir, "part").select("p_partkey", "p_retailprice"), "p_retailprice", windows, "lo", "hi", 300).select("p_partkey", "lo")


@query("SELECT e.event_id, (SELECT max(f.event_id) FROM events f WHERE f.user_id = e.user_id AND f.event_type = 'purchase' AND f.ts = (SELECT max(g.ts) FROM events g WHERE g.user_id = e.user_id AND g.event_type = 'purchase' AND g.ts <= e.ts)) purchase FROM events e WHERE e.event_type = 'click'")
def join_asof(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return ops.asof_join(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts"), "user_id", "ts", "purchase").select("event_id", "purchase")


@query("SELECT c_custkey, o_orderkey FROM (SELECT o_custkey c_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) r FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer)) WHERE r <= 3")
def join_lateral(spark, sf_dir):
    c, o = _co(spark, sf_dir)
    return ops.top_per_group(c.join(o, F.col("c_custkey") == F.col("o_custkey")), ["c_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 3).select("c_custkey", "o_orderkey")


@query("SELECT l_returnflag, l_linestatus, count(*) n, round(sum(l_quantity), 2) qty, round(avg(l_extendedprice), 4) price, min(l_discount) low, max(l_tax) high FROM lineitem GROUP BY ALL")
def agg_basic(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.min("l_discount").alias("low"), F.max("l_tax").alias("high"))


@query("SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') f, round(sum(o_totalprice) FILTER (WHERE o_orderstatus = 'O'), 2) o FROM orders GROUP BY ALL")
def agg_filter(spark, sf_dir):
    load(spark, sf_dir, "orders").createOrReplaceTempView("gd_orders")
    return spark.sql("SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') f, round(sum(o_totalprice) FILTER (WHERE o_orderstatus = 'O'), 2) o FROM gd_orders GROUP BY o_orderpriority")


@query("SELECT l_returnflag, count(DISTINCT l_suppkey) s, count(DISTINCT l_partkey) p FROM lineitem GROUP BY ALL")
def agg_distinct(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("s"), F.countDistinct("l_partkey").alias("p"))


@query("SELECT p_type, round(stddev_samp(p_retailprice), 4) sd, round(var_pop(p_retailprice), 2) var, max_by(p_partkey, p_retailprice * 100000 + p_partkey) top FROM part GROUP BY ALL")
def agg_stats(spark, sf_dir):
    return load(spark, sf_dir, "part").groupBy("p_type").agg(F.round(F.stddev_samp("p_retailprice"), 4).alias("sd"), F.round(F.var_pop("p_retailprice"), 2).alias("var"), F.max_by("p_partkey", F.col("p_retailprice") * 100000 + F.col("p_partkey")).alias("top"))


@query("SELECT p_type, p_size, count(*) n FROM part GROUP BY ROLLUP (p_type, p_size)")
def agg_rollup(spark, sf_dir):
    return load(spark, sf_dir, "part").rollup("p_type", "p_size").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, grouping_id(o_orderstatus, o_orderpriority) g, count(*) n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(spark, sf_dir):
    return load(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.grouping_id().alias("g"), F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_gsets(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, count(*) FILTER (WHERE o_orderstatus = 'F') F, count(*) FILTER (WHERE o_orderstatus = 'O') O, count(*) FILTER (WHERE o_orderstatus = 'P') P FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY ALL")
def agg_pivot(spark, sf_dir):
    c, o = load(spark, sf_dir, "customer"), load(spark, sf_dir, "orders")
    return c.join(o, F.col("c_custkey") == F.col("o_custkey")).groupBy("c_mktsegment").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0)


@query("SELECT l_returnflag, unnest(['q', 't']) k, unnest([round(sum(l_quantity), 2), round(sum(l_tax), 2)]) v FROM lineitem GROUP BY l_returnflag")
def agg_unpivot(spark, sf_dir):
    wide = load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.sum("l_tax"), 2).alias("t"))
    return wide.unpivot("l_returnflag", ["q", "t"], "k", "v")


@query("SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) nations FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def agg_collect(spark, sf_dir):
    n, r = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    return n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("nations"))


@query()
def agg_approx(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.5).alias("median"), F.expr("hll_sketch_estimate(hll_sketch_agg(l_suppkey))").alias("suppliers"))


@query("SELECT o_orderkey, rank() OVER w r, dense_rank() OVER w d, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey) n FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def win_rank(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.row_number().over(w.orderBy("o_orderpriority", "o_orderkey")).alias("n"))


@query("SELECT p_partkey, ntile(4) OVER w q, round(percent_rank() OVER w, 6) p, round(cume_dist() OVER w, 6) c FROM part WINDOW w AS (PARTITION BY p_type ORDER BY p_retailprice, p_partkey)")
def win_ntile(spark, sf_dir):
    w = Window.partitionBy("p_type").orderBy("p_retailprice", "p_partkey")
    return load(spark, sf_dir, "part").select("p_partkey", F.ntile(4).over(w).alias("q"), F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("c"))


@query("SELECT event_id, lag(event_type) OVER w before, lead(event_id, 2) OVER w after2, first_value(event_id) OVER w first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, sf_dir, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after2"), F.first("event_id").over(w).alias("first"))


@query("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) s FROM orders")
def win_frame_rows(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return load(spark, sf_dir, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("s"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderpriority ORDER BY d RANGE BETWEEN 7 PRECEDING AND CURRENT ROW) n FROM (SELECT *, epoch(o_orderdate) // 86400 d FROM orders)")
def win_frame_range(spark, sf_dir):
    w = Window.partitionBy("o_orderpriority").orderBy("d").rangeBetween(-7, 0)
    days = load(spark, sf_dir, "orders").withColumn("d", F.floor(F.unix_timestamp(F.col("o_orderdate").cast("timestamp")) / 86400))
    return days.select("o_orderkey", F.count("*").over(w).alias("n"))


@query("SELECT o_orderkey, round(o_totalprice / sum(o_totalprice) OVER (PARTITION BY o_custkey), 9) share FROM orders")
def win_share(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey", F.round(F.col("o_totalprice") / F.sum("o_totalprice").over(Window.partitionBy("o_custkey")), 9).alias("share"))


@query("SELECT s_suppkey, s_acctbal FROM supplier ORDER BY s_acctbal DESC, s_suppkey LIMIT 10")
def limit_topk(spark, sf_dir):
    return load(spark, sf_dir, "supplier").orderBy(F.desc("s_acctbal"), "s_suppkey").select("s_suppkey", "s_acctbal").limit(10)


@query("SELECT s_suppkey FROM supplier ORDER BY s_nationkey, s_suppkey LIMIT 5 OFFSET 3")
def limit_offset(spark, sf_dir):
    return load(spark, sf_dir, "supplier").orderBy("s_nationkey", "s_suppkey").select("s_suppkey").offset(3).limit(5)


@query("SELECT p_partkey, p_brand, p_size FROM part")
def sort_multi(spark, sf_dir):
    return load(spark, sf_dir, "part").orderBy(F.asc_nulls_last("p_brand"), F.desc_nulls_first("p_size"), "p_partkey").select("p_partkey", "p_brand", "p_size")


for _name, _op in {"union": "UNION", "union_all": "UNION ALL", "intersect": "INTERSECT", "intersect_all": "INTERSECT ALL", "except": "EXCEPT", "except_all": "EXCEPT ALL"}.items():
    QUERIES[f"set_{_name}_whole"] = lambda spark, sf_dir, name=_name: ops.set_operation(load(spark, sf_dir, "documents").select(F.col("doc_id").alias("k")), load(spark, sf_dir, "labels").select(F.col("doc_id").alias("k")), name)
    ORACLE[f"set_{_name}_whole"] = f"SELECT doc_id k FROM documents {_op} SELECT doc_id FROM labels"
    QUERIES[f"set_{_name}"] = lambda spark, sf_dir, name=_name: ops.set_operation(load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("k")), load(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k")), name)
    ORACLE[f"set_{_name}"] = f"SELECT l_suppkey k FROM lineitem {_op} SELECT n_nationkey FROM nation"


@query("SELECT p_partkey, upper(split_part(p_name, ' ', 1)) w, length(p_name) n, replace(p_brand, 'Brand', 'B') b, p_name LIKE '%small%' AS s, levenshtein(p_type, 'SMALL') d, substr(p_name, 2, 3) x FROM part")
def fn_string(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.upper(F.split_part("p_name", F.lit(" "), F.lit(1))).alias("w"), F.length("p_name").alias("n"), F.replace("p_brand", F.lit("Brand"), F.lit("B")).alias("b"), F.col("p_name").like("%small%").alias("s"), F.levenshtein("p_type", F.lit("SMALL")).alias("d"), F.substring("p_name", 2, 3).alias("x"))


@query("SELECT o_orderkey, year(o_orderdate)::INT y, month(o_orderdate)::INT m, strftime(date_trunc('quarter', o_orderdate), '%Y-%m-%d') q, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT d FROM orders")
def fn_date(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_format(F.date_trunc("quarter", "o_orderdate"), "yyyy-MM-dd").alias("q"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("d"))


@query("SELECT p_partkey, round(ln(p_retailprice), 6) l, round(sqrt(p_size), 6) s, p_partkey % 7 m, greatest(p_size, 20) g, p_size & 5 b FROM part")
def fn_math(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("l"), F.round(F.sqrt("p_size"), 6).alias("s"), F.pmod("p_partkey", F.lit(7)).alias("m"), F.greatest("p_size", F.lit(20)).alias("g"), F.col("p_size").bitwiseAND(5).alias("b"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) n, round(embedding[1]::DOUBLE, 6) f, len(embedding)::INT d FROM embeddings")
def fn_array(spark, sf_dir):
    v = F.transform("embedding", lambda x: x.cast("double"))
    return load(spark, sf_dir, "embeddings").select("vec_id", F.round(F.aggregate(v, F.lit(0.0), lambda a, x: a + x * x), 6).alias("n"), F.round(F.element_at("embedding", 1).cast("double"), 6).alias("f"), F.size("embedding").alias("d"))


@query("SELECT event_id, (props::JSON->>'k')::INT k FROM events")
def fn_json(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"))


@query("SELECT event_id, (props::JSON->>'k')::INT k FROM events")
def fn_variant(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k"))


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) scheme, regexp_extract(url, '://([^/?#]+)', 1) host, regexp_extract(url, '/(\\d+)', 1) num FROM pages")
def fn_url(spark, sf_dir):
    return load(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host"), F.regexp_extract("url", r"/(\d+)", 1).alias("num"))


@query("SELECT o_orderstatus, map_extract(m, 'n')[1] n, map_extract(m, 'c')[1] c FROM (SELECT o_orderstatus, MAP {'n': count(*), 'c': count(DISTINCT o_custkey)} m FROM orders GROUP BY o_orderstatus)")
def fn_map(spark, sf_dir):
    rows = load(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.create_map(F.lit("n"), F.count("*"), F.lit("c"), F.countDistinct("o_custkey")).alias("m"))
    return rows.select("o_orderstatus", F.col("m")["n"].alias("n"), F.col("m")["c"].alias("c"))


_COS = "list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda x: x[1]::DOUBLE * x[2]::DOUBLE)) / sqrt(list_sum(list_transform(a.embedding, lambda x: x::DOUBLE * x::DOUBLE))) / sqrt(list_sum(list_transform(b.embedding, lambda x: x::DOUBLE * x::DOUBLE)))"


@query(f"SELECT a, b, round(c, 6) c FROM (SELECT a.vec_id a, b.vec_id b, {_COS} c, row_number() OVER (PARTITION BY a.vec_id ORDER BY {_COS} DESC, b.vec_id) r FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0) WHERE r <= 3")
def fn_vector(spark, sf_dir):
    """Exact three nearest vectors of a stated query set (ids divisible by 20) among all."""
    return ops.nearest(load(spark, sf_dir, "embeddings"), "vec_id", "embedding", F.col("vec_id") % 20 == 0, 3)


@query("SELECT p_partkey, lower(p_brand) || '/' || p_size k FROM part")
def udf_scalar(spark, sf_dir):
    f = F.udf(lambda a, b: f"{a.lower()}/{b}", "string")
    return load(spark, sf_dir, "part").select("p_partkey", f("p_brand", "p_size").alias("k"))


@query("SELECT p_partkey, round(p_retailprice * 1.1, 4) k FROM part")
def udf_arrow(spark, sf_dir):
    @F.pandas_udf("double")
    def f(x: pd.Series) -> pd.Series:
        return x * 1.1

    return load(spark, sf_dir, "part").select("p_partkey", F.round(f("p_retailprice"), 4).alias("k"))


@query("SELECT l_returnflag, count(*) n, round(sum(l_quantity * l_discount), 4) v FROM lineitem GROUP BY l_returnflag")
def udf_grouped(spark, sf_dir):
    """A partial aggregate in Arrow batches, then one row a batch and key is summed."""
    def partial(batches):
        for x in batches:
            g = (x["l_quantity"] * x["l_discount"]).groupby(x["l_returnflag"]).agg(["size", "sum"]).reset_index()
            g.columns = ["l_returnflag", "n", "v"]
            yield g

    rows = load(spark, sf_dir, "lineitem").select("l_returnflag", "l_quantity", "l_discount").mapInPandas(partial, "l_returnflag string, n long, v double")
    return rows.groupBy("l_returnflag").agg(F.sum("n").alias("n"), F.round(F.sum("v"), 4).alias("v"))


@query("SELECT p_partkey, unnest(regexp_split_to_array(p_name, ' ')) w FROM part")
def udf_udtf(spark, sf_dir):
    from pyspark.sql.functions import udtf

    @udtf(returnType="w string")
    class Words:
        def eval(self, text: str):
            for w in (text or "").split(" "):
                yield (w,)

    spark.udtf.register("gd_words", Words)
    load(spark, sf_dir, "part").createOrReplaceTempView("gd_part")
    return spark.sql("SELECT p_partkey, w FROM gd_part, LATERAL gd_words(p_name)")


def _view(text):
    def run(spark, sf_dir):
        for t in ("customer", "orders", "nation", "region", "supplier"):
            load(spark, sf_dir, t).createOrReplaceTempView(t)
        return spark.sql(text)

    return run


for _name, _text in {
    "subquery_scalar": "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders)",
    "subquery_exists": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')",
    "subquery_in": "SELECT n_name FROM nation WHERE n_nationkey IN (SELECT s_nationkey FROM supplier)",
    "subquery_correlated": "SELECT c_custkey, (SELECT max(o_orderkey) FROM orders WHERE o_custkey = c_custkey) AS last FROM customer",
    "cte_recursive": "WITH RECURSIVE t(n, f) AS (SELECT CAST(1 AS BIGINT), CAST(1 AS BIGINT) UNION ALL SELECT n + 1, f * (n + 1) FROM t WHERE n < 10) SELECT n, f FROM t",
}.items():
    QUERIES[_name], ORACLE[_name] = _view(_text), _text

for _fmt in ("parquet", "csv", "json", "orc", "triples"):
    QUERIES[f"io_roundtrip_{_fmt}"] = lambda spark, sf_dir, fmt=_fmt: files.round_trip(load(spark, sf_dir, "nation").select(F.concat(F.lit("n"), F.col("n_nationkey").cast("string")).alias("s"), F.lit("part_of").alias("p"), F.concat(F.lit("r"), F.col("n_regionkey").cast("string")).alias("o")), fmt, shared_path(spark, "io") + "/x")
    ORACLE[f"io_roundtrip_{_fmt}"] = "SELECT 'n' || n_nationkey s, 'part_of' p, 'r' || n_regionkey o FROM nation"


@query("SELECT o_custkey FROM orders GROUP BY o_custkey HAVING count(DISTINCT o_orderstatus) = (SELECT count(DISTINCT o_orderstatus) FROM orders)")
def join_division(spark, sf_dir):
    """Relational division: customers with orders of every status that there is."""
    o = load(spark, sf_dir, "orders").select("o_custkey", "o_orderstatus").distinct()
    return ops.divide(o, "o_custkey", "o_orderstatus", o.select("o_orderstatus").distinct())


_UP = "SELECT 'n' || n_nationkey a, 'r' || n_regionkey b FROM nation UNION SELECT 's' || s_suppkey, 'n' || s_nationkey FROM supplier"


@query(f"WITH RECURSIVE e AS ({_UP}), t(a, b) AS (SELECT a, b FROM e UNION SELECT t.a, e.b FROM t JOIN e ON t.b = e.a) SELECT a, b FROM t")
def join_closure(spark, sf_dir):
    """Transitive closure of supplier in nation in region."""
    n, s = load(spark, sf_dir, "nation"), load(spark, sf_dir, "supplier")
    name = lambda x, c: F.concat(F.lit(x), F.col(c).cast("string"))
    up = n.select(name("n", "n_nationkey").alias("a"), name("r", "n_regionkey").alias("b")).unionByName(s.select(name("s", "s_suppkey").alias("a"), name("n", "s_nationkey").alias("b")))
    return ops.closure(up, "a", "b")


_S = "p AS (SELECT DISTINCT l_orderkey o, l_suppkey s FROM lineitem), e AS (SELECT DISTINCT x.s a, y.s b FROM p x JOIN p y ON x.o = y.o AND x.s < y.s)"


@query(f"WITH {_S} SELECT count(*) n FROM e x JOIN e y ON x.b = y.a JOIN e z ON z.a = x.a AND z.b = y.b")
def join_cliques(spark, sf_dir):
    """Triangles of suppliers that share an order, by ordered edges: each is met once, from its least member."""
    p = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o"), F.col("l_suppkey").alias("s")).distinct()
    e = p.join(p.select(F.col("o").alias("o2"), F.col("s").alias("t")), (F.col("o") == F.col("o2")) & (F.col("s") < F.col("t"))).select(F.col("s").alias("a"), F.col("t").alias("b")).distinct()
    return ops.count_cliques(e, 3)


@query("SELECT o_orderstatus, count(*) n FROM orders GROUP BY o_orderstatus")
def sample_strata(spark, sf_dir):
    """Sizes of strata put together again from the parts of a random split and of a stratified sample and its rest."""
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus")
    a, b = o.randomSplit([0.8, 0.2], seed=7)
    kept = a.sampleBy("o_orderstatus", {"F": 0.5, "O": 0.1, "P": 1.0}, seed=3)
    rest = a.join(kept.select(F.col("o_orderkey").alias("k")), F.col("o_orderkey") == F.col("k"), "left_anti")
    return kept.unionByName(rest).unionByName(b).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("SELECT n_regionkey r, count(*) n FROM nation GROUP BY n_regionkey")
def io_partitioned(spark, sf_dir):
    """Written by region and read with partitions pruned, one read a region."""
    folder = shared_path(spark, "io") + "/nations"
    load(spark, sf_dir, "nation").withColumn("part", F.col("n_regionkey")).write.partitionBy("part").parquet(folder)
    back = spark.read.parquet(folder)
    parts = [back.where(F.col("part") == r["part"]).select(F.col("n_regionkey").alias("r")) for r in back.select("part").distinct().collect()]
    return reduce(lambda a, b: a.unionByName(b), parts).groupBy("r").agg(F.count("*").alias("n"))


@query("SELECT count(*) lines, sum(length(r_name)) letters FROM region")
def io_text(spark, sf_dir):
    folder = shared_path(spark, "io") + "/names"
    load(spark, sf_dir, "region").select("r_name").write.text(folder)
    return spark.read.text(folder).agg(F.count("*").alias("lines"), F.sum(F.length("value")).alias("letters"))


@query("SELECT i src, 'next' elabel, (i + 1) % 50 dst FROM range(50) t(i)")
def io_generated(spark, sf_dir):
    """The Python data source of a ring of edges."""
    spark.dataSource.register(files.RingSource)
    return spark.read.format("graphdigest_ring").option("n", 50).option("parts", 3).load()
