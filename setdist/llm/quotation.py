"""Quotation linking: conversations in reply order, with each message's quotes taken out and tied to
the messages they came from. DataFrame functions only."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from setdist.llm.common import salted_pair
from setdist.runtime import Scratch

_CUT, _MARK = "\u0001", "\u0002"
#: Messages of one thread that go into one record at most.
RECORD_TURNS = 128
#: The end of a line, in lower case, that says who wrote the quote under it.
ATTRIBUTION = r"(^|[ \t])(wrote|writes|said|schrieb|schreibt|écrit|escribió|escribe)([ \t][^:]*)?:[ \t]*\z"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """`body` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def parsed_lines(text: Column) -> Column:
    """Array of (level, body, said) a line: `>` signs before anything but blanks count as the level; `said` is
    true of an attribution, a line that a deeper quote follows and that ends like ATTRIBUTION. U+0001 and U+0002,
    which mark places in between, count as blanks."""

    def line(x: Column) -> Column:
        head = F.regexp_extract(x, r"^[ \t>]*", 0)
        level = F.length(head) - F.length(F.replace(head, F.lit(">"), F.lit("")))
        return F.struct(level.alias("level"), F.when(level > 0, F.substr(x, F.length(head) + 1)).otherwise(x).alias("body"))

    clean = F.translate(F.coalesce(text, F.lit("")), _CUT + _MARK, "  ")
    said = lambda all_: F.transform(all_, lambda x, i: F.struct(x["level"].alias("level"), x["body"].alias("body"), F.coalesce(F.get(all_, i + 1)["level"] > x["level"], F.lit(False)) & F.lower(x["body"]).rlike(ATTRIBUTION)))
    marked = let(F.transform(F.split(clean, "\r?\n", -1), line), said)
    return F.transform(marked, lambda x: F.struct(x["level"].alias("level"), x["body"].alias("body"), x["col3"].alias("said")))


def passages(lines: Column) -> Column:
    """Array of (level, norm): neighbouring lines of one level that aren't blank or attributions are one
    passage; norm is its text in lower case with single spaces."""

    def part(all_: Column, x: Column, i: Column) -> Column:
        before = F.get(all_, i - 1)
        goes_on = (i > 0) & (before["level"] == x["level"]) & (F.trim(before["body"]) != "")
        return F.when(F.coalesce(goes_on, F.lit(False)), F.concat(F.lit(" "), x["body"])).otherwise(F.concat(F.lit(_CUT), x["level"].cast("string"), F.lit(_MARK), x["body"]))

    def read(x: Column) -> Column:
        norm = F.lower(F.trim(F.regexp_replace(F.substring_index(x, _MARK, -1), r"[ \t\r\n\x0B\f]+", " ")))
        return F.struct(F.substring_index(x, _MARK, 1).cast("int").alias("level"), norm.alias("norm"))

    joined = let(F.filter(lines, lambda x: ~x["said"]), lambda all_: F.array_join(F.transform(all_, lambda x, i: part(all_, x, i)), ""))
    parts = F.filter(F.split(joined, _CUT, -1), lambda x: x != "")
    return F.filter(F.transform(parts, read), lambda p: p["norm"] != "")


def sentences(norm: Column) -> Column:
    return F.filter(F.split(F.regexp_replace(norm, "([.!?]) ", "$1" + _CUT), _CUT, -1), lambda x: x != "")


def _traced(quotes: DataFrame, owners: DataFrame, scratch: Scratch, tag: str) -> DataFrame:
    """`quotes` (conv_id, turn, k, ...) whose text `k` stands first in an earlier turn, with from_turn."""
    asked = quotes.groupBy("k").agg(F.count("*").alias("n"))
    sources = scratch.put(owners.groupBy("k").agg(F.min("turn").alias("from_turn")).join(asked, "k"), f"{tag}sources")
    left, right = salted_pair(quotes, sources, "k", "n", quotes.count())
    return left.join(right.drop("n"), ["k", "salt"]).filter("from_turn < turn").drop("salt")


def linked(messages: DataFrame) -> DataFrame:
    """Per row of `messages` (conv_id, turn, role, text): conv_id, turn, role, body (the text without
    quoted lines and attributions), n_quoted (quoted passages), max_level, n_linked (quoted passages found
    in an earlier message), parent_turn, root_turn, depth.

    A quoted passage comes from the earliest earlier message of its conversation whose own (unquoted)
    passage has the same normalised text; if there is none, from the message that most of its sentences
    come from, each traced alike (equals: the latest). The parent is the message that most level-one
    passages come from, of equals the latest; root_turn and depth follow the parents. Without a
    parent root_turn is the row's turn and depth 0. A message is (conv_id, turn): rows that share
    them share the links. Rows with a null conv_id or turn link to nothing; a null text is empty.
    Texts are tied by a 128-bit hash of conversation and text. Other columns are not read."""
    spark, scratch = messages.sparkSession, Scratch(messages.sparkSession, "quotes")
    rows = messages.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), parsed_lines(F.col("text")).alias("lines"))
    key = lambda norm: F.unhex(F.md5(F.concat(F.col("conv_id").cast("string"), F.lit(_CUT), norm).cast("binary")))
    named = rows.filter(F.col("conv_id").isNotNull() & F.col("turn").isNotNull())
    split = named.select("conv_id", "turn", F.explode(passages(F.col("lines"))).alias("p")).select("conv_id", "turn", "p.level", "p.norm", key(F.col("p.norm")).alias("k"))
    quoted = split.filter("level > 0").groupBy("conv_id", "turn", "level", "k").agg(F.count("*").alias("times"), F.first("norm").alias("norm"))
    quotes = scratch.put(quoted, "quotes")
    own = split.filter("level = 0")
    whole = scratch.put(_traced(quotes.drop("norm"), own.select("k", "turn"), scratch, "whole"), "found")
    each = lambda t, *c: t.select(*c, F.explode(sentences(F.col("norm"))).alias("s")).withColumn("k", key(F.col("s"))).drop("s")
    passage = ["conv_id", "turn", "level", "passage"]
    parts = scratch.put(each(quotes.join(whole.select("conv_id", "turn", "level", "k"), ["conv_id", "turn", "level", "k"], "left_anti").withColumnRenamed("k", "passage"), *passage, "times"), "parts")
    traced = _traced(parts, each(own.drop("k"), "conv_id", "turn").select("k", "turn"), scratch, "part")
    most = traced.groupBy(*passage, "from_turn").agg(F.count("*").alias("hits"), F.first("times").alias("times")).groupBy(*passage).agg(F.max_by("from_turn", F.struct("hits", "from_turn")).alias("from_turn"), F.first("times").alias("times"))
    found = scratch.put(whole.select("conv_id", "turn", "level", "times", "from_turn").unionByName(most.drop("passage")), "all")

    votes = found.groupBy("conv_id", "turn", "from_turn").agg(F.sum("times").alias("times"), F.sum(F.when(F.col("level") == 1, F.col("times")).otherwise(0)).alias("direct"))
    best = F.max_by("from_turn", F.when(F.col("direct") > 0, F.struct("direct", "from_turn")))
    replies = votes.groupBy("conv_id", "turn").agg(F.sum("times").alias("n_linked"), best.alias("parent_turn"))
    replies = scratch.put(replies, "replies")
    up = scratch.put(replies.filter("parent_turn is not null").select("conv_id", "turn", F.col("parent_turn").alias("above"), F.lit(1).cast("long").alias("depth")), "up0")
    k = 0
    while True:  # each round doubles the way up, so there are as many as the depth's logarithm
        on = up.select("conv_id", F.col("turn").alias("above"), F.col("above").alias("_above"), F.col("depth").alias("_depth"))
        met = up.join(on, ["conv_id", "above"], "left")
        nxt = scratch.put(met.select("conv_id", "turn", F.coalesce("_above", "above").alias("above"), (F.col("depth") + F.coalesce("_depth", F.lit(0))).alias("depth"), F.col("_above").isNotNull().alias("moved")), f"up{k + 1}")
        moved = not nxt.filter("moved").isEmpty()
        scratch.drop(f"up{k}")
        up, k = nxt.drop("moved"), k + 1
        if not moved:
            break
    info = scratch.put(replies.join(up, ["conv_id", "turn"], "left").select(F.col("conv_id").alias("_c"), F.col("turn").alias("_t"), "n_linked", "parent_turn", F.col("above").alias("_root"), F.col("depth").alias("_depth")), "info")
    joined = rows.join(info, (rows["conv_id"] == info["_c"]) & (rows["turn"] == info["_t"]), "left")
    quoted = F.filter(passages(F.col("lines")), lambda p: p["level"] > 0)
    body = F.array_join(F.transform(F.filter("lines", lambda x: (x["level"] == 0) & ~x["said"]), lambda x: x["body"]), "\n")
    return joined.select(
        "conv_id", "turn", "role", body.alias("body"), F.size(quoted).cast("long").alias("n_quoted"), F.array_max(F.transform("lines", lambda x: x["level"])).cast("long").alias("max_level"),
        F.coalesce("n_linked", F.lit(0)).cast("long").alias("n_linked"), "parent_turn", F.coalesce("_root", "turn").alias("root_turn"), F.coalesce("_depth", F.lit(0)).cast("long").alias("depth"),
    )


def reply_ordered(messages: DataFrame) -> DataFrame:
    """Records for training: conv_id, root_turn, part, piece, n_messages, n_quoted, n_linked, links, chat. A thread
    is all messages under one root, in turn order, so each comes after what it replies to; role and unquoted
    text of each stand in turn, and `links` has turn:parent:depth of each. A thread is cut every RECORD_TURNS
    turns into parts, and a part with more messages (rows that share turns) into pieces of as many, so a
    record is bounded and no message is left out. Equal rows count once. A message with a null conv_id or turn
    is a record of its own."""
    loose = F.when(F.col("conv_id").isNull() | F.col("turn").isNull(), F.md5(F.concat(F.coalesce("role", F.lit("")), F.lit(_CUT), F.col("body")).cast("binary")))
    each = linked(messages).drop("max_level").distinct().withColumn("loose", loose).withColumn("part", F.floor(F.col("turn") / F.lit(float(RECORD_TURNS))))
    thread = ["conv_id", "root_turn", "part", "loose"]
    number = F.row_number().over(Window.partitionBy(*thread).orderBy("turn", "role", "body", "n_quoted"))
    each = each.withColumn("piece", F.floor((number - 1) / F.lit(float(RECORD_TURNS))))
    held = each.groupBy(*thread, "piece").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "body", "n_quoted", "n_linked", "parent_turn", "depth"))).alias("m"))
    chat = F.array_join(F.transform("m", lambda x: F.concat(F.lit("<|"), F.coalesce(x["role"], F.lit("")), F.lit("|>\n"), F.trim(x["body"]))), "\n")
    text = lambda c: F.coalesce(c.cast("string"), F.lit(""))
    links = F.array_join(F.transform("m", lambda x: F.concat_ws(":", text(x["turn"]), text(x["parent_turn"]), text(x["depth"]))), ",")
    total = lambda c: F.aggregate("m", F.lit(0).cast("long"), lambda n, x: n + x[c]).alias(c)
    return held.select("conv_id", "root_turn", "part", "piece", F.size("m").cast("long").alias("n_messages"), total("n_quoted"), total("n_linked"), links.alias("links"), chat.alias("chat"))


def record_digests(messages: DataFrame) -> DataFrame:
    """reply_ordered(), with the chat as its length and SHA-256."""
    out = reply_ordered(messages)
    return out.select(*[c for c in out.columns if c != "chat"], F.length("chat").cast("long").alias("n_chars"), F.sha2(F.col("chat").cast("binary"), 256).alias("chat_sha256"))


SQL = r"""
WITH RECURSIVE lines AS (
  SELECT row_number() OVER (ORDER BY conv_id, turn, role, text) AS mid, conv_id, turn, role,
    string_split(replace(replace(replace(coalesce(text, ''), chr(13) || chr(10), chr(10)), chr(1), ' '), chr(2), ' '), chr(10)) AS ls
  FROM conversations
),
each AS (SELECT mid, conv_id, turn, role, i, ls[i] AS line FROM (SELECT *, unnest(range(1, len(ls) + 1)) AS i FROM lines)),
lev AS (
  SELECT mid, conv_id, turn, role, i, length(head) - length(replace(head, '>', '')) AS level,
    CASE WHEN head LIKE '%>%' THEN substr(line, length(head) + 1) ELSE line END AS body
  FROM (SELECT *, regexp_extract(line, '^[ \t>]*') AS head FROM each)
),
marked AS (
  SELECT *, coalesce(lead(level) OVER (PARTITION BY mid ORDER BY i) > level, false) AND regexp_matches(lower(body), '(^|[ \t])(wrote|writes|said|schrieb|schreibt|écrit|escribió|escribe)([ \t][^:]*)?:[ \t]*\z') AS said FROM lev
),
starts AS (
  SELECT *, CASE WHEN lag(level) OVER w = level AND trim(lag(body) OVER w) <> '' THEN 0 ELSE 1 END AS new
  FROM marked WHERE NOT said WINDOW w AS (PARTITION BY mid ORDER BY i)
),
pass AS (
  SELECT mid, g, conv_id, turn, level, lower(trim(regexp_replace(string_agg(body, ' ' ORDER BY i), '[ \t\r\n\x0B\f]+', ' ', 'g'))) AS norm
  FROM (SELECT *, sum(new) OVER (PARTITION BY mid ORDER BY i) AS g FROM starts) GROUP BY mid, conv_id, turn, level, g
),
sent AS (
  SELECT * FROM (SELECT mid, g, conv_id, turn, level, norm, unnest(string_split(regexp_replace(norm, '([.!?]) ', '\1' || chr(1), 'g'), chr(1))) AS s FROM pass WHERE norm <> '') WHERE s <> ''
),
own AS (SELECT conv_id, norm, min(turn) AS from_turn FROM pass WHERE level = 0 AND norm <> '' GROUP BY 1, 2),
own_s AS (SELECT conv_id, s, min(turn) AS from_turn FROM sent WHERE level = 0 GROUP BY 1, 2),
whole AS (
  SELECT p.mid, p.g, p.conv_id, p.turn, p.level, o.from_turn FROM pass p JOIN own o ON p.conv_id = o.conv_id AND p.norm = o.norm
  WHERE p.level > 0 AND p.norm <> '' AND o.from_turn < p.turn
),
hits AS (
  SELECT q.mid, q.g, q.conv_id, q.turn, q.level, o.from_turn, count(*) AS hits FROM sent q JOIN own_s o ON q.conv_id = o.conv_id AND q.s = o.s
  WHERE q.level > 0 AND o.from_turn < q.turn AND NOT EXISTS (SELECT 1 FROM whole w WHERE w.mid = q.mid AND w.g = q.g) GROUP BY 1, 2, 3, 4, 5, 6
),
found AS (
  SELECT conv_id, turn, level, from_turn FROM whole
  UNION ALL
  SELECT conv_id, turn, level, from_turn FROM (SELECT *, row_number() OVER (PARTITION BY mid, g ORDER BY hits DESC, from_turn DESC) AS r FROM hits) WHERE r = 1
),
cnt AS (SELECT conv_id, turn, from_turn, count(*) AS times, count(*) FILTER (WHERE level = 1) AS direct FROM found GROUP BY 1, 2, 3),
rep AS (
  SELECT c.conv_id, c.turn, sum(times) AS n_linked, (
    SELECT d.from_turn FROM cnt d WHERE d.conv_id = c.conv_id AND d.turn = c.turn AND d.direct > 0 ORDER BY d.direct DESC, d.from_turn DESC LIMIT 1) AS parent_turn
  FROM cnt c GROUP BY 1, 2
),
up AS (
  SELECT conv_id, turn, parent_turn AS above, 1 AS depth FROM rep WHERE parent_turn IS NOT NULL
  UNION ALL
  SELECT u.conv_id, u.turn, r.parent_turn, u.depth + 1 FROM up u JOIN rep r ON r.conv_id = u.conv_id AND r.turn = u.above WHERE r.parent_turn IS NOT NULL
),
roots AS (SELECT conv_id, turn, min(above) AS root, max(depth) AS depth FROM up GROUP BY 1, 2),
bodies AS (
  SELECT mid, conv_id, turn, role, coalesce(string_agg(CASE WHEN level = 0 AND NOT said THEN body END, chr(10) ORDER BY i), '') AS body
  FROM marked GROUP BY 1, 2, 3, 4
),
quoted AS (SELECT mid, count(*) AS n FROM pass WHERE level > 0 AND norm <> '' GROUP BY 1),
message AS (
  SELECT DISTINCT b.conv_id, b.turn, b.role, b.body, coalesce(q.n, 0) AS n_quoted, CAST(coalesce(r.n_linked, 0) AS BIGINT) AS n_linked, r.parent_turn, coalesce(t.root, b.turn) AS root_turn, coalesce(t.depth, 0) AS depth
  FROM bodies b LEFT JOIN quoted q ON q.mid = b.mid LEFT JOIN rep r ON r.conv_id = b.conv_id AND r.turn = b.turn
  LEFT JOIN roots t ON t.conv_id = b.conv_id AND t.turn = b.turn
),
keyed AS (
  SELECT *, CAST(floor(turn / 128.0::DOUBLE) AS BIGINT) AS part, CASE WHEN conv_id IS NULL OR turn IS NULL THEN md5(coalesce(role, '') || chr(1) || body) END AS loose FROM message
),
numbered AS (
  SELECT *, CAST(floor((row_number() OVER (PARTITION BY conv_id, root_turn, part, loose ORDER BY turn NULLS FIRST, role NULLS FIRST, body, n_quoted) - 1) / 128.0::DOUBLE) AS BIGINT) AS piece FROM keyed
)
SELECT conv_id, root_turn, part, piece, count(*) AS n_messages, CAST(sum(n_quoted) AS BIGINT) AS n_quoted, CAST(sum(n_linked) AS BIGINT) AS n_linked,
  string_agg(coalesce(CAST(turn AS VARCHAR), '') || ':' || coalesce(CAST(parent_turn AS VARCHAR), '') || ':' || depth, ',' ORDER BY turn NULLS FIRST, role NULLS FIRST, body, n_quoted) AS links,
  length(string_agg('<|' || coalesce(role, '') || '|>' || chr(10) || trim(body), chr(10) ORDER BY turn NULLS FIRST, role NULLS FIRST, body, n_quoted)) AS n_chars,
  sha256(string_agg('<|' || coalesce(role, '') || '|>' || chr(10) || trim(body), chr(10) ORDER BY turn NULLS FIRST, role NULLS FIRST, body, n_quoted)) AS chat_sha256
FROM numbered GROUP BY conv_id, root_turn, part, piece, loose
"""
