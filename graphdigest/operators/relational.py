"""Relational operators that Spark lacks or that need a fixed form: range and as-of joins, top rows of groups, exact
nearest vectors of a query set, set operations by name."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphdigest.plans.lineage import BROADCAST_NARROW_ROWS, durable, sized


def equi_join(left: DataFrame, right: DataFrame, a: str, b: str, how: str = "inner") -> DataFrame:
    return left.join(right, left[a] == right[b], how)


def hinted(left: DataFrame, right: DataFrame, a: str, b: str, strategy: str) -> DataFrame:
    """The same join under a strategy: broadcast, shuffle_hash, merge or shuffle_replicate_nl."""
    return left.join(right.hint(strategy), left[a] == right[b])


def range_join(points: DataFrame, at: str, intervals: DataFrame, low: str, high: str, width: float) -> DataFrame:
    """Points with low <= at < high: intervals are laid out over bins of a width, points look into one bin."""
    bins = intervals.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return points.withColumn("_at", F.floor(F.col(at) / width)).join(bins, (F.col("_at") == F.col("_bin")) & (F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_at", "_bin")


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """``left`` with the value of the last row of ``right`` of the same key not after it (the largest value of equal
    times): one union and one window, no join of all pairs."""
    both = left.withColumns({value: F.lit(None).cast(right.schema[value].dataType), "_side": F.lit(1)}).unionByName(right.withColumn("_side", F.lit(0)), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(ts, "_side", F.asc_nulls_first(value)).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").drop("_side")


def top_per_group(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each group."""
    return df.withColumn("_rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_rank") <= k).drop("_rank")


def divide(pairs: DataFrame, key: str, item: str, wanted: DataFrame) -> DataFrame:
    """Keys that are paired with every one of the ``wanted`` items (a column of that name)."""
    asked = durable(wanted.select(F.col(item).alias("_w")).distinct())
    held = pairs.join(sized(asked), F.col(item) == F.col("_w"), "left_semi").groupBy(key).agg(F.countDistinct(item).alias("_n"))
    return held.where(F.col("_n") == asked.count()).select(key)


def closure(edges: DataFrame, a: str, b: str, max_rounds: int = 60) -> DataFrame:
    """(a, b) of every path, by doubling: a round joins paths with paths, so rounds grow with the logarithm of the
    longest one."""
    now = durable(edges.select(F.col(a).alias("a"), F.col(b).alias("b")).distinct())
    n = now.count()
    for _ in range(max_rounds):
        longer = now.join(now.select(F.col("a").alias("m"), F.col("b").alias("c")), F.col("b") == F.col("m")).select("a", F.col("c").alias("b"))
        now = durable(now.unionByName(longer).distinct())
        before, n = n, now.count()
        if n == before:
            return now.withColumnsRenamed({"a": a, "b": b})
    raise RuntimeError("the closure still grows")


def cliques(edges: DataFrame, k: int) -> DataFrame:
    """v0 < v1 < ...: every clique of k vertices once, of edges (a, b) with a < b and no repetition."""
    rows = edges.select(F.col("a").alias("v0"), F.col("b").alias("v1"))
    for i in range(2, k):
        step = edges.select(F.col("a").alias("_a"), F.col("b").alias(f"v{i}"))
        rows = rows.join(step, F.col(f"v{i - 1}") == F.col("_a")).drop("_a")
        for j in range(i - 1):
            side = edges.select(F.col("a").alias("_x"), F.col("b").alias("_y"))
            rows = rows.join(side, (F.col(f"v{j}") == F.col("_x")) & (F.col(f"v{i}") == F.col("_y")), "left_semi")
    return rows


#: Vertices of one word of a neighbour set; sums of their bits stay positive.
WORD = 62


def count_cliques(edges: DataFrame, k: int) -> DataFrame:
    """(n): how many cliques of k > 2 vertices there are, of edges (a, b) with whole numbers a < b and no repetition.

    The last vertex is not listed: later neighbours are bit sets, cut into words of 62 numbers, and each clique of k - 1
    vertices counts the bits that its vertices' sets share. A word stands for up to 62 of the rows that cliques would make.
    """
    edges = durable(edges.select("a", "b"))
    bit = F.expr(f"shiftleft(1L, cast(pmod(b, {WORD}) as int))")
    words = durable(edges.groupBy("a", F.floor(F.col("b") / WORD).alias("word")).agg(F.bit_or(bit).alias("bits")))
    n = words.count()
    rows = cliques(edges, k - 1) if k > 3 else edges.select(F.col("a").alias("v0"), F.col("b").alias("v1"))
    for i in range(k - 1):
        own = sized(words.select(F.col("a").alias("_a"), F.col("word").alias(f"_w{i}"), F.col("bits").alias(f"_b{i}")), n, BROADCAST_NARROW_ROWS)
        on = F.col(f"v{i}") == F.col("_a")
        rows = rows.join(own, on if i == 0 else on & (F.col("_w0") == F.col(f"_w{i}"))).drop("_a")
    shared = reduce(lambda x, y: x.bitwiseAND(y), [F.col(f"_b{i}") for i in range(k - 1)])
    return rows.agg(F.coalesce(F.sum(F.bit_count(shared).cast("long")), F.lit(0)).alias("n"))


def set_operation(a: DataFrame, b: DataFrame, name: str) -> DataFrame:
    return {"union": lambda: a.union(b).distinct(), "union_all": lambda: a.union(b), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}[name]()


#: Asked vectors of one broadcast block.
BLOCK = 256


def nearest(df: DataFrame, key: str, vector: str, asked: Column, k: int) -> DataFrame:
    """(a, b, c): the k vectors of largest cosine to each asked one, the asked ones being a stated query set.

    Queries are dealt to blocks; each row is met with whole blocks, packed into one row each, and gives the k best of
    its chunk: rows are grouped by block and hash bucket, partial winners by query, so that no task ranks more than a
    bucket's rows for a query and the shuffles carry k rows a query and bucket.
    """
    unit = lambda v: F.transform(v, lambda x: x.cast("double") / F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, y: s + y.cast("double") * y.cast("double"))))
    q = df.where(asked).select(F.col(key).alias("a"), unit(F.col(vector)).alias("x"))
    blocks = durable(q.groupBy(F.pmod(F.xxhash64("a"), F.lit(max(1, q.count() // BLOCK + 1))).alias("block")).agg(F.collect_list(F.struct("a", "x")).alias("q")))
    rows = df.select(F.col(key).alias("b"), unit(F.col(vector)).alias("y"), F.pmod(F.xxhash64(key), F.lit(64)).alias("bucket"))
    dot = lambda x: F.aggregate(F.zip_with(x, "y", lambda s, t: s * t), F.lit(0.0), lambda s, t: s + t)
    met = rows.join(sized(blocks)).select("b", "bucket", F.inline(F.transform("q", lambda r: F.struct(r["a"].alias("a"), dot(r["x"]).alias("c"))))).where("a <> b")
    part = top_per_group(met, ["a", "bucket"], [F.desc("c"), F.asc("b")], k)
    return top_per_group(part, ["a"], [F.desc("c"), F.asc("b")], k).select("a", "b", F.round("c", 6).alias("c"))
