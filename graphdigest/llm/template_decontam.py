"""Benchmark decontamination by template canonicalisation, in DataFrame functions only.

Numbers, the units after them and names (capitalised words inside a sentence) become typed placeholders. Windows of
template words of every whole document are hash-joined to those of the benchmark items. Windows that hit at one
alignment have to fill the item's slots consistently: one value of the item always stands for one value in the
document. So verbatim passages and re-parameterised ones are both found; an item leaks into a document if enough of
its windows are hit. A second template, in lower case and without names, finds copies in other capitals: a position
of an item counts if either template hits it. Parts and edited copies have too few such windows; they leak by a run of
hits at one alignment or by shorter windows at nearby alignments.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from graphdigest.llm import common

#: Words of a window, words of it that have to be no placeholder, and share of an item's windows that makes a leak.
WINDOW, LITERAL, SHARE = 8, 4, 0.4
#: Words of a run of hits that makes a leak; words of a short window and of it that are no placeholders.
RUN, SHORT, SHORT_LITERAL = 13, 5, 3
#: Words of a short window that have to be no placeholder for it to single out a document: as a window has LITERAL such
#: words and two short ones cover it, each leak has one with half of them.
SEED_LITERAL = 2
#: fixed values: units that are placeholders after a number
UNITS = "mm cm dm km mg kg ml cl dl min hrs hours hour days day weeks week months month years year minutes minute seconds second meters metres meter metre miles mile feet foot inches inch pounds pound ounces ounce grams gram liters litres liter litre gallons gallon dollars dollar euros euro cents cent percent degrees degree kb mb gb tb hz khz mhz ghz mph kph kmh"
NUMBER, UNIT, NAME = "\ue001", "\ue002", "\ue003"
SPACE = r"[\x20\x09-\x0D]+"
_SLOT = f"[{NUMBER}{UNIT}{NAME}]"


def _plain(text: Column) -> Column:
    """The text without characters that stand for placeholders; few texts have any."""
    return F.when(text.contains(NUMBER) | text.contains(UNIT) | text.contains(NAME), F.regexp_replace(text, _SLOT, "?")).otherwise(text)


def _marked(t: Column, text: Column) -> Column:
    """``t``, made of ``text``, with numbers and units as placeholders, in lower case and without marks at the ends of
    words. Patterns begin by looking at one character, which turns most places down before any look behind."""
    n = F.regexp_replace(t, r"(?=[+\-\d])[+-]?\d+(?:[.,:/]\d+)*", NUMBER)
    n = F.regexp_replace(n, rf"(?i)({NUMBER}\x20?)(?:{'|'.join(sorted(UNITS.split(), key=lambda u: (-len(u), u)))})(?!\p{{L}})", f"$1{UNIT}")
    return _bare(F.when(text.rlike(r"\d"), n).otherwise(t))


def _bare(t: Column) -> Column:
    """``t`` in lower case and without marks at the ends of words."""
    return F.regexp_replace(F.lower(t), r"(?=[.,;:!?\"')\](\[])(?:(?<=[^\x20\x09-\x0D])[.,;:!?\"')\]]+(?=[\x20\x09-\x0D]|$)|(?<=^|[\x20\x09-\x0D])[\"'(\[]+(?=[^\x20\x09-\x0D]))", "")


def template(text: Column) -> Column:
    """The text with placeholders, in lower case and without marks at the ends of words; white space isn't touched, so
    that its words correspond to those of the text."""
    return _marked(F.regexp_replace(_plain(text), r"(?=\p{Lu})(?<=[\p{L}\d,;)] )\p{Lu}[\p{L}'’-]*", NAME), text)


def folded(text: Column) -> Column:
    """The template without names, which is the same for a text in any capitals."""
    return _marked(_plain(text), text)


def verbatim(text: Column) -> Column:
    """The text in lower case and without marks at the ends of words, its numbers, units and names as they are."""
    return _bare(_plain(text))


def words(text: Column) -> Column:
    return F.split(text, SPACE)


def _hashes(t: Column, size: int) -> Column:
    """The hashes of the windows of so many words, by position from 0."""
    at = F.when(F.size(t) >= size, F.sequence(F.lit(0), F.size(t) - size)).otherwise(F.array().cast("array<int>"))
    return F.transform(at, lambda i: F.xxhash64(F.slice(t, i + 1, size), F.lit(size)))


def _templates(texts: DataFrame) -> DataFrame:
    """``texts`` (with x) with t, the words of its template, and f, those without names, null if they are the same."""
    named = texts.withColumn("s", template(F.col("x")))
    return named.withColumn("t", words(F.col("s"))).withColumn("f", F.when(F.col("s").contains(NAME), words(folded(F.col("x"))))).drop("s")


def item_windows(benchmark: DataFrame, item: str, text: str, most: int = WINDOW, literal: int = LITERAL, least: int = 1) -> DataFrame:
    """item, size, pos, h, raw (the window's words), slots (places of placeholders), kind (0 with names, 1 without):
    windows of ``most`` words with enough literal ones, of items shorter than that the whole item, of items of fewer than
    ``least`` words none. A window without names is only listed as kind 0."""
    split = benchmark.where(F.col(item).isNotNull() & F.col(text).isNotNull()).select(F.col(item).alias("item"), F.trim(F.col(text)).alias("x")).where("x <> ''")
    split = _templates(split).withColumn("w", words(F.col("x"))).where("size(t) > 0 AND size(t) = size(w)")
    kinds = split.select("item", "w", F.explode(F.array(F.struct(F.lit(0).alias("kind"), F.col("t")), F.struct(F.lit(1).alias("kind"), F.col("f").alias("t")))).alias("v")).select("item", "w", "v.kind", "v.t").where("size(t) = size(w)").where(F.size("t") >= least)
    sized = kinds.withColumn("size", F.least(F.size("t"), F.lit(most)))
    at = sized.select("item", "size", "kind", "w", "t", F.explode(F.sequence(F.lit(0), F.size("t") - F.col("size"))).alias("pos"))
    cut = at.select("item", "size", "kind", "pos", F.slice("w", F.col("pos") + 1, F.col("size")).alias("raw"), F.slice("t", F.col("pos") + 1, F.col("size")).alias("t"))
    slots = F.filter(F.sequence(F.lit(0), F.col("size") - 1), lambda i: F.get("t", i).rlike(_SLOT))
    out = cut.select("item", "size", "kind", "pos", F.xxhash64("t", F.col("size")).alias("h"), "raw", slots.alias("slots")).where((F.col("size") - F.size("slots")) * most >= literal * F.col("size"))
    return out.groupBy("item", "size", "pos", "h", "raw", "slots").agg(F.min("kind").alias("kind"))


def _windows(texts: DataFrame, sizes: list[int]) -> DataFrame:
    """k, th, size, pos, h, kind of the windows of texts (k, th, x); one without names is only listed as kind 0."""
    arrays = _templates(texts).select("k", "th", *[_hashes(F.col(c), s).alias(f"{c}{s}") for s in sizes for c in "tf"])
    other = lambda t, f: F.zip_with(t, f, lambda a, b: F.when(a.isNull() | (a != b), b))
    placed = lambda h, s, kind: F.transform(h, lambda h, i: F.struct(F.lit(s).alias("size"), i.alias("pos"), h.alias("h"), F.lit(kind).alias("mine")))
    none = F.array().cast("array<struct<size:int,pos:int,h:bigint,mine:int>>")
    each = [x for s in sizes for x in (placed(F.col(f"t{s}"), s, 0), F.when(F.size(f"f{s}") > 0, placed(other(F.col(f"t{s}"), F.col(f"f{s}")), s, 1)).otherwise(none))]
    return arrays.select("k", "th", F.inline(F.concat(*each))).where("h IS NOT NULL")


def _sizes(bench: DataFrame) -> list[int]:
    return sorted({r["size"] for r in bench.select("size").distinct().collect()})  # at most WINDOW of them


def find_leaks(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", share: float = SHARE) -> DataFrame:
    """A row for each document and item that leaks into it: key, item, n_windows (of the item), n_matched, share.

    An item leaks by ``share`` of its windows, by hits in a row that make RUN words, or by ``share`` of its short
    windows at alignments less than a window apart. The figures are those of the template with names if it alone makes
    the leak by share, else those of both templates together; a leak by a run or short windows can have a lower share.
    Items of at least SHORT words that have no window with enough literal words leak by ``share`` of their windows of
    the very words, in any capitals (not by other values: their templates are little more than placeholders).

    Null texts and texts without windows leak nothing; items without words, and those of fewer than SHORT words that are
    mostly placeholders, can't be found; documents that share a key are told apart by their text and reported under it once an item, with the most
    windows; rows without a key are reported under null; empty tables give no rows; other columns aren't read. Texts
    without any short window of the benchmark are left out first. Only narrow windows meet the benchmark's, which are
    broadcast if they are few.
    """
    seeds = common.durable(item_windows(benchmark, item, item_text, SHORT, SEED_LITERAL).select("size", "h").distinct())
    long = item_windows(benchmark, item, item_text).withColumn("short", F.lit(False))
    bench = common.durable(long.unionByName(item_windows(benchmark, item, item_text, SHORT, SHORT_LITERAL, WINDOW).withColumn("short", F.lit(True))))
    # 0: the template with names only, 1: either, 2: either, short windows
    of_modes = lambda df: df.withColumn("mode", F.explode(F.array_compact(F.array(F.when(~F.col("short") & (F.col("kind") == 0), 0), F.when(F.col("short"), 2).otherwise(1)))))
    totals = common.durable(of_modes(bench).groupBy(F.col("item").alias("i"), F.col("mode").alias("o")).agg(F.countDistinct("pos").alias("n_windows")))
    picked = docs.select(F.col(key).alias("k"), F.col(text).alias("x")).where(F.col("x").isNotNull())
    named = picked.select("k", "x", F.xxhash64("x").alias("th"))
    verbatim_leaks = _verbatim_leaks(named, benchmark, bench, item, item_text, share)
    touched = _windows(named, _sizes(seeds) or [SHORT]).join(common.sized(seeds.select(F.col("h").alias("sh")).distinct()), F.col("h") == F.col("sh"), "left_semi")
    touched = common.durable(touched.select(F.col("k").alias("nk"), F.col("th").alias("nth")).distinct())
    named = named.join(common.sized(touched, most=common.BROADCAST_NARROW_ROWS), F.col("k").eqNullSafe(F.col("nk")) & (F.col("th") == F.col("nth")), "left_semi")
    keys = bench.select(F.col("h").alias("bh"), "item", F.col("pos").alias("bpos"), F.col("kind").alias("theirs"), "short", (F.size("slots") > 0).alias("open"))
    met = _windows(named, _sizes(bench) or [WINDOW]).join(common.sized(keys), F.col("h") == F.col("bh")).select("k", "th", "item", "pos", "bpos", "theirs", "short", F.greatest("mine", "theirs").alias("kind"), "open")
    hits = common.durable(of_modes(met))
    filled = hits.where("open").select("k", "th", "item", "pos", "bpos", "theirs", "short", "mode")
    if not filled.isEmpty():
        hits = hits.join(common.sized(_clashes(named, bench, filled)), (F.col("k").eqNullSafe(F.col("ck"))) & (F.col("th") == F.col("cth")) & (F.col("item") == F.col("ci")) & (F.col("mode") == F.col("cm")) & (F.col("pos") - F.col("bpos") == F.col("shift")), "left_anti")
    hits = hits.select("k", "th", "item", "mode", "bpos", (F.col("pos") - F.col("bpos")).alias("shift"))
    windows = hits.where("mode < 2").groupBy("k", "th", "item", "mode").agg(F.countDistinct("bpos").alias("m")).groupBy("k", "item", "mode").agg(F.max("m").alias("n_matched"))
    counted = windows.join(common.sized(totals), (F.col("item") == F.col("i")) & (F.col("mode") == F.col("o"))).select("k", "item", "mode", "n_windows", "n_matched")
    by_share = counted.where(F.col("n_matched") >= share * F.col("n_windows"))
    order = Window.partitionBy("k", "th", "item", "shift").orderBy("bpos")
    rows = hits.where("mode = 1").select("k", "th", "item", "shift", "bpos").distinct().withColumn("run", F.col("bpos") - F.row_number().over(order))
    by_run = rows.groupBy("k", "th", "item", "shift", "run").agg(F.count("*").alias("n")).where(F.col("n") + WINDOW - 1 >= RUN).select("k", "item")
    # each two alignments less than half a bucket apart share one of the two
    buckets = F.explode(F.array(F.floor(F.col("shift") / (2 * WINDOW)) * 2, F.floor((F.col("shift") + WINDOW) / (2 * WINDOW)) * 2 + 1))
    short = hits.where("mode = 2").withColumn("bucket", buckets).groupBy("k", "th", "item", "bucket").agg(F.countDistinct("bpos").alias("n"))
    by_short = short.join(common.sized(totals.where("o = 2")), F.col("item") == F.col("i")).where(F.col("n") >= share * F.col("n_windows")).select("k", "item")
    parts = by_run.unionByName(by_short).distinct().join(common.sized(totals.where("o = 1")), F.col("item") == F.col("i"), "left").select("k", "item", F.lit(2).alias("mode"), F.coalesce("n_windows", F.lit(0)).alias("n_windows"), F.lit(0).cast("long").alias("n_matched"))
    # of a leak by parts, the windows that are matched nonetheless
    parts = parts.unionByName(counted.where("mode = 1").select("k", "item", F.lit(3).alias("mode"), "n_windows", "n_matched"))
    every = by_share.unionByName(parts).groupBy("k", "item").agg(F.min(F.struct("mode", "n_windows", "n_matched")).alias("v"), F.max(F.when(F.col("mode") == 3, F.col("n_matched"))).alias("also")).where("v.mode < 3")
    n = F.when(F.col("v.mode") == 2, F.coalesce("also", F.lit(0))).otherwise(F.col("v.n_matched"))
    every = every.select("k", "item", F.col("v.n_windows").alias("n_windows"), n.alias("n_matched"))
    every = every if verbatim_leaks is None else every.unionByName(verbatim_leaks)
    n = F.col("n_matched")
    return every.select(F.col("k").alias(key), F.col("item").alias(item), "n_windows", "n_matched", F.when(F.col("n_windows") > 0, n / F.col("n_windows")).otherwise(0.0).alias("share"))


def _verbatim_leaks(named: DataFrame, benchmark: DataFrame, bench: DataFrame, item: str, text: str, share: float) -> DataFrame | None:
    """k, item, n_windows, n_matched of the items that have no window in ``bench``, by windows of their very words; None if
    there are no such items, so that texts are not read again for them."""
    listed = bench.select(F.col("item").alias("i")).distinct()
    rest = benchmark.where(F.col(item).isNotNull() & F.col(text).isNotNull()).select(F.col(item).alias("item"), words(verbatim(F.trim(F.col(text)))).alias("t")).where(F.size("t") >= SHORT)
    rest = rest.join(common.sized(listed), F.col("item") == F.col("i"), "left_anti").withColumn("size", F.least(F.size("t"), F.lit(WINDOW)))
    cut = rest.select("item", "size", "t", F.explode(F.sequence(F.lit(0), F.size("t") - F.col("size"))).alias("bpos"))
    keys = common.durable(cut.select("item", "size", "bpos", F.xxhash64(F.slice("t", F.col("bpos") + 1, F.col("size")), F.col("size")).alias("bh")).distinct())
    sizes = _sizes(keys)
    if not sizes:
        return None
    totals = keys.groupBy(F.col("item").alias("i")).agg(F.countDistinct("bpos").alias("n_windows"))
    said = named.select("k", "th", words(verbatim(F.col("x"))).alias("t")).select("k", "th", F.explode(F.concat(*[F.array_distinct(_hashes(F.col("t"), s)) for s in sizes])).alias("h"))
    met = said.join(common.sized(keys.select("item", "bpos", "bh")), F.col("h") == F.col("bh"))
    counted = met.groupBy("k", "th", "item").agg(F.countDistinct("bpos").alias("m")).groupBy("k", "item").agg(F.max("m").alias("n_matched"))
    return counted.join(common.sized(totals), F.col("item") == F.col("i")).where(F.col("n_matched") >= share * F.col("n_windows")).select("k", "item", "n_windows", "n_matched")


def _clashes(named: DataFrame, bench: DataFrame, filled: DataFrame) -> DataFrame:
    """Alignments (ck, cth, ci, cm, shift) in which one value of the item's slots meets two values of the document's."""
    wanted = common.durable(filled.select(F.col("k").alias("wk"), F.col("th").alias("wth")).distinct())
    raw = named.join(common.sized(wanted), F.col("k").eqNullSafe(F.col("wk")) & (F.col("th") == F.col("wth"))).select("wk", "wth", words(F.col("x")).alias("w")).dropDuplicates(["wk", "wth"])
    at = raw.join(filled, F.col("wk").eqNullSafe(F.col("k")) & (F.col("wth") == F.col("th"))).select("k", "th", "item", "pos", "bpos", "theirs", "short", "mode", F.slice("w", F.col("pos") + 1, WINDOW).alias("mine"))
    own = common.sized(bench.where("size(slots) > 0").select(F.col("item").alias("i"), F.col("pos").alias("p"), F.col("kind").alias("j"), F.col("short").alias("brief"), "raw", "slots"))
    value = lambda words, i: F.regexp_replace(F.lower(F.get(words, i)), r"[.,;:!?\"'()\[\]]+$", "")
    pairs = at.join(own, (F.col("item") == F.col("i")) & (F.col("bpos") == F.col("p")) & (F.col("theirs") == F.col("j")) & (F.col("short") == F.col("brief"))).select("k", "th", "item", "mode", (F.col("pos") - F.col("bpos")).alias("shift"), F.explode(F.transform("slots", lambda s: F.struct(value("raw", s).alias("a"), value("mine", s).alias("b")))).alias("v"))
    values = pairs.groupBy("k", "th", "item", "mode", "shift", "v.a").agg(F.min("v.b").alias("low"), F.max("v.b").alias("high"))
    return common.durable(values.where("low <> high").select(F.col("k").alias("ck"), F.col("th").alias("cth"), F.col("item").alias("ci"), F.col("mode").alias("cm"), "shift").distinct())


def drop_leaks(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` without the documents into which an item leaks; all columns unchanged, whatever their names.

    Rows without a key and null or empty texts stay; rows that share a key go together; an empty table, or an empty
    benchmark, loses nothing.
    """
    gk = common.fresh_name(docs, "gk")
    gone = common.durable(find_leaks(docs, benchmark, key, text).where(F.col(key).isNotNull()).select(F.col(key).alias(gk)).distinct())
    return docs.join(common.sized(gone), F.col(key) == F.col(gk), "left_anti")


def _oracle_template(x: str) -> str:
    t = f"regexp_replace({x}, '{_SLOT}', '?', 'g')"
    for _ in range(2):  # neighbours need a second pass where nothing can look behind
        t = rf"regexp_replace({t}, '([\p{{L}}\d,;){NAME}] )\p{{Lu}}[\p{{L}}''’-]*', '\1{NAME}', 'g')"
    t = rf"regexp_replace({t}, '[+-]?\d+(?:[.,:/]\d+)*', '{NUMBER}', 'g')"
    t = rf"regexp_replace({t}, '(?i)({NUMBER} ?)(?:{'|'.join(sorted(UNITS.split(), key=lambda u: (-len(u), u)))})([^\p{{L}}]|$)', '\1{UNIT}\2', 'g')"
    t = rf"""regexp_replace(lower({t}), '([^\x20\x09-\x0D])[.,;:!?"'')\]]+([\x20\x09-\x0D]|$)', '\1\2', 'g')"""
    return rf"""regexp_replace({t}, '(^|[\x20\x09-\x0D])["''(\[]+([^\x20\x09-\x0D])', '\1\2', 'g')"""


#: DuckDB SQL for find_leaks over documents and benchmark, for items of a window or more.
ORACLE_SQL = rf"""
WITH b AS (
  SELECT item_id, regexp_split_to_array(trim(text), '[\x20\x09-\x0D]+') w, regexp_split_to_array({_oracle_template('trim(text)')}, '[\x20\x09-\x0D]+') t
  FROM benchmark WHERE text IS NOT NULL),
bw AS (SELECT item_id, p, w[p:p + {WINDOW - 1}] w, t[p:p + {WINDOW - 1}] t FROM (SELECT *, unnest(range(1, len(t) - {WINDOW - 2})) p FROM b)),
bo AS (SELECT * FROM bw WHERE len(list_filter(t, lambda x: NOT regexp_matches(x, '{_SLOT}'))) >= {LITERAL}),
n AS (SELECT item_id, count(DISTINCT p) n_windows FROM bo GROUP BY item_id),
d AS (
  SELECT doc_id, regexp_split_to_array(text, '[\x20\x09-\x0D]+') w, regexp_split_to_array({_oracle_template('text')}, '[\x20\x09-\x0D]+') t
  FROM documents WHERE text IS NOT NULL),
dw AS (SELECT doc_id, p, w[p:p + {WINDOW - 1}] w, t[p:p + {WINDOW - 1}] t FROM (SELECT *, unnest(range(1, len(t) - {WINDOW - 2})) p FROM d)),
hit AS (SELECT doc_id, item_id, bo.p bp, dw.p - bo.p shift, bo.w bw, dw.w w, bo.t t FROM dw JOIN bo ON dw.t = bo.t),
slot AS (
  SELECT doc_id, item_id, shift, rtrim(lower(bw[i]), '.,;:!?"''()[]') a, rtrim(lower(w[i]), '.,;:!?"''()[]') b
  FROM (SELECT *, unnest(range(1, {WINDOW + 1})) i FROM hit) WHERE regexp_matches(t[i], '{_SLOT}')),
bad AS (SELECT DISTINCT doc_id, item_id, shift FROM slot GROUP BY doc_id, item_id, shift, a HAVING min(b) <> max(b)),
m AS (SELECT doc_id, item_id, count(DISTINCT bp) n_matched FROM hit ANTI JOIN bad USING (doc_id, item_id, shift) GROUP BY doc_id, item_id)
SELECT doc_id, item_id, n_windows, n_matched, n_matched / n_windows AS share
FROM m JOIN n USING (item_id) WHERE n_matched >= {SHARE} * n_windows
"""
