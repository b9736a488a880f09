"""Quotation linking: replies are joined to the messages that they quote, in DataFrame functions only.

Quote marks at the start of a line give its nesting level. Runs of lines of one level are passages; normalised and
hashed, they and their paragraphs, lines and sentences are joined to the whole texts, paragraphs, lines and sentences
of other messages of the thread. Of the messages that were the last to say a part of a passage before it was quoted, it
comes from the one that covers most of it, the latest of several that cover as much. A reply hangs on the latest message
that its outermost quotes come from; without such a quote, on the turn before it. These links make a tree of each
thread; a reply to another message than the turn before it begins a branch, which is a conversation of its own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from graphdigest.llm import common

MARKS = r"^((?:[ \t]*>)+)[ \t]?"
QUOTED = r"(?m)^[ \t]*>"
#: fixed values: lines that announce a quote
ANNOUNCED = r"(?i)^[ \t]*(?:on .{1,200} wrote|am .{1,200} schrieb.{0,100}|le .{1,200} a écrit|el .{1,200} escribió)[ \t]*:[ \t]*$"
#: Turns of one bucket; a thread of any length is numbered bucket by bucket.
BUCKET = 1024
#: Where a passage is cut; sentences don't depend on how the lines are wrapped.
CUTS = (r"\n\s*\n", r"\n", r"(?<=[.!?])\s+|\n\s*\n")
#: Share of a quoted passage that a message has to cover.
COVERED = 0.5


def normalised(passage: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(passage), r"[^\p{L}\p{N}]+", " "))


def _digest(passage: Column) -> Column:
    text = normalised(passage)
    return F.when(F.length(text) > 0, F.sha2(text, 256))


def marked_lines(text: Column) -> Column:
    """(level, line without marks) of each line."""
    marks = lambda x: F.regexp_extract(x, MARKS, 1)
    return F.transform(F.split(text, r"\r?\n"), lambda x: F.struct(F.length(F.regexp_replace(marks(x), "[^>]", "")).alias("level"), F.regexp_replace(x, MARKS, "").alias("line")))


def own_text(text: Column) -> Column:
    """The text without quotes and the lines that announce them."""
    kept = F.filter(marked_lines(text), lambda x: (x["level"] == 0) & ~x["line"].rlike(ANNOUNCED))
    plain = F.trim(F.regexp_replace(F.array_join(F.transform(kept, lambda x: x["line"]), "\n"), r"\n{3,}", "\n\n"))
    return F.when(text.rlike(QUOTED), plain).otherwise(text)


def _passages(lines: Column) -> Column:
    """(level, passage) of the runs of lines of one level, quotes only."""
    n = F.size(lines)
    level = lambda i: F.get(lines, i)["level"]
    begins = F.filter(F.sequence(F.lit(0), n - 1), lambda i: (i == 0) | (level(i) != F.coalesce(level(i - 1), F.lit(-1))))
    ends = F.concat(F.slice(begins, 2, F.greatest(F.size(begins), F.lit(1))), F.array(n))
    runs = F.zip_with(begins, ends, lambda a, b: F.struct(level(a).alias("level"), F.array_join(F.transform(F.slice(lines, a + 1, b - a), lambda x: x["line"]), "\n").alias("passage")))
    return F.filter(runs, lambda r: r["level"] > 0)


def numbered_turns(messages: DataFrame) -> DataFrame:
    """thread, turn, previous (the turn before), position (from 0) of each different turn. Within a bucket of turns a
    window counts; over the buckets of a thread, their counts are summed; so no task holds a long thread's turns."""
    turns = messages.where("thread IS NOT NULL AND turn IS NOT NULL").select("thread", "turn").distinct().withColumn("bucket", F.floor(F.col("turn") / BUCKET))
    within = Window.partitionBy("thread", "bucket").orderBy("turn")
    over = Window.partitionBy("thread").orderBy("bucket")
    buckets = turns.groupBy("thread", "bucket").agg(F.count("*").alias("n"), F.max("turn").alias("last"))
    before = common.durable(buckets.select(F.col("thread").alias("t"), F.col("bucket").alias("b"), F.coalesce(F.sum("n").over(over.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("skip"), F.lag("last").over(over).alias("end")))
    counted = turns.select("thread", "turn", "bucket", F.lag("turn").over(within).alias("lag"), (F.row_number().over(within) - 1).alias("rank"))
    return counted.join(common.sized(before), (F.col("thread") == F.col("t")) & (F.col("bucket") == F.col("b"))).select("thread", "turn", F.coalesce("lag", "end").alias("previous"), (F.col("rank") + F.col("skip")).alias("position"))


def latest_before(rows: DataFrame, keys: list[str], value: str, itself: bool) -> DataFrame:
    """``rows`` with latest, the largest ``value`` among the rows of the same keys with an earlier turn (or, if
    ``itself``, that turn too). Windows reach over a bucket of turns, and over the buckets' maxima."""
    rows = rows.withColumn("bucket", F.floor(F.col("turn") / BUCKET))
    within = Window.partitionBy(*keys, "bucket").orderBy("turn").rangeBetween(Window.unboundedPreceding, 0 if itself else -1)
    over = Window.partitionBy(*keys).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    tops = rows.groupBy(*keys, "bucket").agg(F.max(value).alias("top"))
    carried = common.durable(tops.select(*[F.col(c).alias(f"b_{c}") for c in (*keys, "bucket")], F.max("top").over(over).alias("carried")).where("carried IS NOT NULL"))
    same = [F.col(c) == F.col(f"b_{c}") for c in (*keys, "bucket")]
    near = rows.withColumn("near", F.max(value).over(within))
    out = near.join(common.sized(carried), same, "left").withColumn("latest", F.coalesce("near", "carried"))
    return out.drop("near", "carried", "bucket", *[f"b_{c}" for c in (*keys, "bucket")])


def reply_tree(turns: DataFrame) -> DataFrame:
    """thread, turn, branch, position: the turn that begins its branch, and how many messages are above it in its chain
    of replies. ``turns`` has thread, turn, previous, position (by turns) and quoted.

    The turns of a branch follow each other, so that only branches, not turns, hang on one another; their depths are
    summed by pointer doubling, in as many rounds as the logarithm of the deepest nesting.
    """
    off = F.col("quoted").isNotNull() & (F.col("previous").isNull() | (F.col("quoted") != F.col("previous")))
    begun = turns.select("thread", "turn", "quoted", F.col("position").alias("rank"), F.when(off | F.col("previous").isNull(), F.col("turn")).alias("begin"))
    placed = common.durable(latest_before(begun, ["thread"], "begin", True).select("thread", "turn", "rank", F.when(F.col("begin").isNotNull() & F.col("quoted").isNotNull(), F.col("quoted")).alias("answered"), F.col("latest").alias("branch")))
    heads = placed.where("answered IS NOT NULL").select(F.col("thread").alias("bt"), F.col("turn").alias("begin"), F.col("rank").alias("first"), "answered")
    heads = common.durable(heads)
    if heads.isEmpty():
        return placed.select("thread", "turn", "branch", F.col("rank").alias("position"))
    asked = placed.select(F.col("thread").alias("t"), F.col("turn").alias("u"), F.col("rank").alias("ur"), F.col("branch").alias("up"))
    open_ = asked.join(common.sized(heads), (F.col("t") == F.col("bt")) & (F.col("u") == F.col("answered"))).select("bt", "begin", "first", "ur", "up")
    first = heads.select(F.col("bt").alias("t"), F.col("begin").alias("u"), F.col("first").alias("uf"))
    # a branch that hangs on the thread's first one has no head above it, and ranks are depths there
    nodes = open_.join(common.sized(first), (F.col("bt") == F.col("t")) & (F.col("up") == F.col("u")), "left")
    nodes = common.durable(nodes.select("bt", "begin", "first", F.when(F.col("uf").isNotNull(), F.col("up")).alias("up"), (F.col("ur") - F.coalesce("uf", F.lit(0)) + 1).alias("depth")))
    while not nodes.where("up IS NOT NULL").isEmpty():
        above = nodes.select(F.col("bt").alias("t"), F.col("begin").alias("u"), F.col("up").alias("next"), F.col("depth").alias("more"))
        joined = nodes.join(common.sized(above), (F.col("bt") == F.col("t")) & (F.col("up") == F.col("u")), "left")
        nodes = common.durable(joined.select("bt", "begin", "first", F.col("next").alias("up"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth")))
    deep = placed.join(common.sized(nodes.select("bt", "begin", "first", "depth")), (F.col("thread") == F.col("bt")) & (F.col("branch") == F.col("begin")), "left")
    return deep.select("thread", "turn", "branch", (F.col("rank") - F.coalesce("first", F.lit(0)) + F.coalesce("depth", F.lit(0))).alias("position"))


def quote_links(messages: DataFrame) -> DataFrame:
    """thread, turn, level, h, source_turn: for each quoted passage the earlier message of the thread that covers most of
    it, in whole or by paragraphs, lines or sentences, among those that were the last to say one of these parts before.
    A part that was said and quoted very often is so met once a quote. ``messages`` has thread, turn, text."""
    quoting = messages.where(F.col("text").rlike(QUOTED) & F.col("thread").isNotNull() & F.col("turn").isNotNull())
    passages = quoting.select("thread", "turn", F.explode(_passages(marked_lines(F.col("text")))).alias("q")).select("thread", "turn", "q.level", "q.passage", _digest(F.col("q.passage")).alias("h")).where("h IS NOT NULL").dropDuplicates(["thread", "turn", "level", "h"])
    cuts = F.array(*[F.struct(F.lit(n).alias("cut"), u.alias("units")) for n, u in enumerate((F.array("passage"), *[F.split("passage", c) for c in CUTS]))])
    units = passages.select("thread", "turn", "level", "h", F.length(normalised(F.col("passage"))).alias("total"), F.explode(cuts).alias("c")).select("thread", "turn", "level", "h", "total", "c.cut", F.explode("c.units").alias("u"))
    quotes = common.durable(units.select("thread", "turn", "level", "h", "total", "cut", F.length(normalised(F.col("u"))).alias("n"), _digest(F.col("u")).alias("uh")).where("uh IS NOT NULL").distinct())
    threads = common.durable(quotes.select(F.col("thread").alias("qt")).distinct())
    own = own_text(F.col("text"))
    parts = F.array_distinct(F.concat(F.array(own), *[F.split(own, c) for c in CUTS]))
    near = messages.where(F.col("text").isNotNull() & F.col("turn").isNotNull()).join(common.sized(threads), F.col("thread") == F.col("qt"), "left_semi")
    sources = near.select(F.col("thread").alias("st"), F.col("turn").alias("source"), F.explode(parts).alias("p")).select("st", "source", _digest(F.col("p")).alias("sh")).where("sh IS NOT NULL").distinct()
    asked = common.durable(quotes.select(F.col("thread").alias("qt"), F.col("uh").alias("qh")).distinct())
    said = common.durable(sources.join(common.sized(asked), (F.col("st") == F.col("qt")) & (F.col("sh") == F.col("qh")), "left_semi"))
    events = said.select(F.col("st").alias("thread"), F.col("sh").alias("uh"), F.col("source").alias("turn"), "source").unionByName(quotes.select("thread", "uh", "turn").distinct().withColumn("source", F.lit(None).cast(said.schema["source"].dataType)))
    last = latest_before(events, ["thread", "uh"], "source", False).where("source IS NULL AND latest IS NOT NULL").select(F.col("thread").alias("lt"), F.col("turn").alias("lu"), F.col("uh").alias("lh"), "latest")
    likely = quotes.join(last, (F.col("thread") == F.col("lt")) & (F.col("turn") == F.col("lu")) & (F.col("uh") == F.col("lh"))).select(F.col("thread").alias("ct"), F.col("turn").alias("cu"), F.col("level").alias("cl"), F.col("h").alias("ch"), "latest").distinct()
    pairs = quotes.join(likely, (F.col("thread") == F.col("ct")) & (F.col("turn") == F.col("cu")) & (F.col("level") == F.col("cl")) & (F.col("h") == F.col("ch")))
    found = pairs.join(said, (F.col("thread") == F.col("st")) & (F.col("uh") == F.col("sh")) & (F.col("source") == F.col("latest")))
    covered = found.groupBy("thread", "turn", "level", "h", "total", "source", "cut").agg(F.sum("n").alias("n")).where(F.col("n") >= COVERED * F.col("total"))
    return covered.groupBy("thread", "turn", "level", "h").agg(F.max(F.struct("n", "source"))["source"].alias("source_turn"))


def reply_conversations(messages: DataFrame, thread: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row a row of ``messages``: thread, branch, position, turn, role, text (without quotes), parent_turn, link, n_quotes, n_linked.

    parent_turn is the message that it answers, position how many are above it in its chain of replies, branch the turn
    that begins its branch: ordered by branch and position, a thread gives one conversation after the other, each
    message after the one it answers, and a branch's first one has the position after its parent's. link is "quote",
    "previous", or null for a message that answers none. A null text stays null; rows without thread or turn have null position and
    parent; rows with one thread and turn are versions of one message; empty tables give no rows; other columns aren't
    read.
    """
    given = messages.select(F.col(thread).alias("thread"), F.col(turn).alias("turn"), F.col(role).alias("role"), F.col(text).alias("text"))
    links = common.durable(quote_links(given))
    first = links.groupBy("thread", "turn").agg(F.min("level").alias("level"), F.countDistinct("h").alias("n_linked"))
    outer = links.join(first.select(F.col("thread").alias("t"), F.col("turn").alias("u"), F.col("level").alias("l"), "n_linked"), (F.col("thread") == F.col("t")) & (F.col("turn") == F.col("u")) & (F.col("level") == F.col("l"))).groupBy("thread", "turn").agg(F.max("source_turn").alias("quoted"), F.max("n_linked").alias("n_linked"))
    turns = numbered_turns(given).join(common.sized(outer.withColumnsRenamed({"thread": "t", "turn": "u"})), (F.col("thread") == F.col("t")) & (F.col("turn") == F.col("u")), "left")
    turns = common.durable(turns.select("thread", "turn", "previous", "position", "quoted", "n_linked"))
    tree = reply_tree(turns).select(F.col("thread").alias("rt"), F.col("turn").alias("ru"), "branch", F.col("position").alias("deep"))
    turns = turns.join(tree, (F.col("thread") == F.col("rt")) & (F.col("turn") == F.col("ru")))
    turns = turns.select(F.col("thread").alias("t"), F.col("turn").alias("u"), "previous", "branch", F.col("deep").alias("position"), "quoted", "n_linked")
    n_quotes = F.when(F.col("text").rlike(QUOTED), F.size(_passages(marked_lines(F.col("text"))))).otherwise(0)
    # a column of its own first: an alias that repeats an input's name would be taken for it inside the lambdas
    given = given.select("thread", "turn", "role", own_text(F.col("text")).alias("own"), n_quotes.alias("n_quotes"))
    placed = given.join(turns, (F.col("thread") == F.col("t")) & (F.col("turn") == F.col("u")), "left")
    return placed.select(
        F.col("thread").alias(thread), "branch", "position", F.col("turn").alias(turn), F.col("role").alias(role), F.col("own").alias(text),
        F.coalesce("quoted", "previous").alias("parent_turn"), F.when(F.col("quoted").isNotNull(), "quote").when(F.col("previous").isNotNull(), "previous").alias("link"),
        "n_quotes", F.coalesce("n_linked", F.lit(0)).alias("n_linked"),
    )


def quoting_replies(messages: DataFrame) -> DataFrame:
    """Conversations in which a message quotes a whole earlier one: of a thread's turns n > 0, that of number
    (conv_id + 7 n) mod n is quoted line by line, above the text. Turns are numbered without holes in the table."""
    earlier = messages.select(F.col("conv_id").alias("qc"), F.col("turn").alias("qt"), F.col("text").alias("quoted"))
    picked = F.when(F.col("turn") > 0, F.pmod(F.col("conv_id") + 7 * F.col("turn"), F.col("turn")))
    both = messages.join(earlier, (F.col("conv_id") == F.col("qc")) & (picked == F.col("qt")), "left")
    lines = F.concat(F.lit("> "), F.regexp_replace("quoted", "\n", "\n> "), F.lit("\n"), F.col("text"))
    return both.select("conv_id", "turn", "role", F.coalesce(lines, F.col("text")).alias("text"))


QUOTING_SQL = """
SELECT m.conv_id, m.turn, m.role, coalesce('> ' || replace(q.text, chr(10), chr(10) || '> ') || chr(10) || m.text, m.text) AS text
FROM conversations m LEFT JOIN conversations q ON q.conv_id = m.conv_id AND m.turn > 0 AND q.turn = (m.conv_id + 7 * m.turn) % greatest(m.turn, 1)
"""

#: DuckDB SQL for reply_conversations over conversations: one line a row, one passage a run of lines of a level.
ORACLE_SQL = r"""
WITH RECURSIVE m AS (SELECT conv_id, turn, role, text, row_number() OVER () r FROM conversations),
l AS (
  SELECT r, i, regexp_extract(line, '^((?:[ \t]*>)+)', 1) marks, regexp_replace(line, '^(?:[ \t]*>)+[ \t]?', '') line
  FROM (SELECT r, unnest(range(1, len(s) + 1)) i, unnest(s) line FROM (SELECT r, regexp_split_to_array(text, '\r?\n') s FROM m WHERE text IS NOT NULL))),
v AS (SELECT r, i, length(regexp_replace(marks, '[^>]', '', 'g')) level, line FROM l),
g AS (SELECT *, i - row_number() OVER (PARTITION BY r, level ORDER BY i) run FROM v),
q AS (SELECT r, level, trim(regexp_replace(lower(string_agg(line, chr(10) ORDER BY i)), '[^\p{L}\p{N}]+', ' ', 'g')) p FROM g WHERE level > 0 GROUP BY r, level, run),
o AS (
  SELECT r, trim(regexp_replace(string_agg(line, chr(10) ORDER BY i), '\n{3,}', chr(10) || chr(10), 'g')) own FROM v
  WHERE level = 0 AND NOT regexp_matches(line, '(?i)^[ \t]*(?:on .{1,200} wrote|am .{1,200} schrieb.{0,100}|le .{1,200} a écrit|el .{1,200} escribió)[ \t]*:[ \t]*$') GROUP BY r),
c AS (SELECT conv_id, turn, role, m.r, CASE WHEN text IS NULL THEN NULL WHEN regexp_matches(text, '(?m)^[ \t]*>') THEN coalesce(own, '') ELSE text END own FROM m LEFT JOIN o USING (r)),
s AS (
  SELECT DISTINCT conv_id, turn, trim(regexp_replace(lower(p), '[^\p{L}\p{N}]+', ' ', 'g')) p
  FROM (SELECT conv_id, turn, unnest(list_concat([own], regexp_split_to_array(own, '\n\s*\n'), regexp_split_to_array(own, '\n'))) p FROM c WHERE own IS NOT NULL)),
k AS (
  SELECT m.conv_id, m.turn, q.level, q.p, max(s.turn) source FROM q JOIN m USING (r) JOIN s ON s.conv_id = m.conv_id AND s.turn < m.turn AND s.p = q.p
  WHERE q.p <> '' GROUP BY ALL),
b AS (SELECT conv_id, turn, max(source) FILTER (WHERE level = low) quoted, count(DISTINCT p) n_linked FROM (SELECT *, min(level) OVER (PARTITION BY conv_id, turn) low FROM k) GROUP BY ALL),
n AS (
  SELECT conv_id, turn, lag(turn) OVER w previous
  FROM (SELECT DISTINCT conv_id, turn FROM m WHERE conv_id IS NOT NULL AND turn IS NOT NULL) WINDOW w AS (PARTITION BY conv_id ORDER BY turn)),
p AS (SELECT conv_id, turn, previous, coalesce(quoted, previous) parent, quoted FROM n LEFT JOIN b USING (conv_id, turn)),
d(conv_id, turn, position, branch) AS (
  SELECT conv_id, turn, 0::BIGINT, turn FROM p WHERE parent IS NULL
  UNION ALL SELECT p.conv_id, p.turn, d.position + 1, CASE WHEN quoted IS NOT NULL AND quoted <> previous THEN p.turn ELSE d.branch END
  FROM d JOIN p ON p.conv_id = d.conv_id AND p.parent = d.turn)
SELECT conv_id, branch, position, turn, role, own AS text, coalesce(quoted, previous) parent_turn,
  CASE WHEN quoted IS NOT NULL THEN 'quote' WHEN previous IS NOT NULL THEN 'previous' END link,
  (SELECT count(*) FROM q WHERE q.r = c.r) n_quotes, coalesce(n_linked, 0) n_linked
FROM c LEFT JOIN (SELECT conv_id, turn, previous FROM n) USING (conv_id, turn) LEFT JOIN d USING (conv_id, turn) LEFT JOIN b USING (conv_id, turn)
"""
#: The same over conversations with quotes.
QUOTING_ORACLE_SQL = ORACLE_SQL.replace("FROM conversations)", f"FROM ({QUOTING_SQL}))", 1)
