"""Conversations from messages that quote each other: nested quote levels, linked to what they quote. DataFrame functions only."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from shapefuse.llm.cluster import cut

# A quote mark at the start of a line, with blanks around it; a line that introduces a quote
QUOTE_MARKS = r"^([ \t]*>)+"
ATTRIBUTION = r"^[ \t]*(On .+ wrote|.+ (schrieb|escribió|a écrit)) ?:[ \t]*$"
#: Turns that one task orders at once, and parts that rows of the same turn are dealt to.
TURNS, PARTS = 64, 64


def lines_of(text: str = "text") -> "F.Column":
    """(level, body) of each line: how many quote marks lead it, and what follows them."""
    lines = F.split(F.coalesce(F.col(text), F.lit("")), r"\r\n|\r|\n")
    marks = lambda x: F.regexp_extract(x, QUOTE_MARKS, 0)
    return F.transform(lines, lambda x: F.struct(F.length(F.regexp_replace(marks(x), "[^>]", "")).alias("level"), F.regexp_replace(x, QUOTE_MARKS + "[ \t]?", "").alias("body")))


def let(value: "F.Column", body: "Callable[[F.Column], F.Column]") -> "F.Column":
    """body(value), with the value worked out once, however often the lambdas inside refer to it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def runs_of(lines: "F.Column") -> "F.Column":
    """(level, body) of each longest run of lines of one level. Each line is looked at a fixed number of times."""
    starts = lambda x: F.filter(F.sequence(F.lit(0), F.size(x) - 1), lambda i: (i == 0) | (F.get(x, i)["level"] != F.get(x, i - 1)["level"]))
    body = lambda x, i, end: F.array_join(F.transform(F.slice(x, i + 1, end - i), lambda y: y["body"]), "\n")
    return let(lines, lambda x: let(starts(x), lambda s: F.transform(s, lambda i, k: F.struct(F.get(x, i)["level"].alias("level"), body(x, i, F.coalesce(F.get(s, k + 1), F.size(x))).alias("body")))))


def normalise(body: "F.Column") -> "F.Column":
    return F.trim(F.regexp_replace(F.lower(body), r"\s+", " "))


def unintroduced(body: "F.Column") -> "F.Column":
    return F.regexp_replace(body, "(?m)" + ATTRIBUTION, "")


def own_lines(body: "F.Column") -> "F.Column":
    """Normalised lines that aren't blank and introduce no quote. Joined by a blank they are the normal form of the text."""
    return F.filter(F.transform(F.split(unintroduced(body), r"\r\n|\r|\n"), normalise), lambda x: x != "")


def parse(messages: DataFrame, text: str = "text") -> DataFrame:
    """Adds ``clean`` (the text without quoted lines and the lines that introduce them) and ``passages``: runs of lines
    of one quote level, without those that introduce a deeper one, as (level, passage, lines that aren't blank), in order."""
    # texts without a quote mark, nearly all of them, are one run as they stand
    quoted = F.coalesce(F.col(text), F.lit("")).rlike(r"(?m)^[ \t]*>")
    whole = F.array(F.struct(F.lit(0).alias("level"), F.coalesce(F.col(text), F.lit("")).alias("body")))
    out = messages.withColumn("_runs", F.when(quoted, runs_of(lines_of(text))).otherwise(whole))
    own = F.filter("_runs", lambda r: r["level"] == 0)
    clean = F.array_join(F.transform(own, lambda r: unintroduced(r["body"])), "\n")
    clean = F.when(quoted, F.regexp_replace(F.regexp_replace(clean, r"\n{3,}", "\n\n"), r"^\s+|\s+$", "")).otherwise(F.coalesce(F.col(text), F.lit("")))
    said = F.transform(F.filter("_runs", lambda r: r["level"] > 0), lambda r: F.struct(r["level"].alias("level"), own_lines(r["body"]).alias("own")))
    passages = F.transform(F.filter(said, lambda r: F.size(r["own"]) > 0), lambda r: F.struct(r["level"].alias("level"), F.array_join(r["own"], " ").alias("passage"), F.size(r["own"]).alias("lines")))
    return out.withColumn("clean", clean).withColumn("passages", F.when(quoted, passages).otherwise(F.expr("cast(array() as array<struct<level:int,passage:string,lines:int>>)"))).drop("_runs")


def link_quotes(parsed: DataFrame) -> DataFrame:
    """(conv_id, turn, uid, level, passage_hash, source_turn) for each quoted passage; the turn is null where no earlier
    message of the conversation holds the passage as its own text, one of its paragraphs or one of its lines, nor as
    lines that follow each other (blank ones aside).

    The originals of a conversation are first reduced to one turn per hash, the earliest, so a line that very many
    messages hold is one row in the join.
    """
    quotes = parsed.select("conv_id", "turn", "uid", F.posexplode("passages").alias("nth", "q")).select("conv_id", "turn", "uid", "nth", F.col("q.level").alias("level"), F.xxhash64("q.passage").alias("h"), F.col("q.lines").alias("lines"))
    text = unintroduced(F.col("clean"))  # as in the passages
    own = F.flatten(F.array(F.array(text), F.split(text, r"\n[ \t]*\n"), F.split(text, r"\n")))
    pieces = parsed.select("conv_id", "turn", F.explode(F.array_distinct(F.transform(own, normalise))).alias("piece")).where("piece != ''")
    wanted = quotes.select(F.col("h").alias("wh"), F.col("conv_id").alias("wc")).distinct()
    first = pieces.select("conv_id", "turn", F.xxhash64("piece").alias("h")).groupBy("conv_id", "h").agg(F.min("turn").alias("source_turn"))
    first = first.join(wanted, (first["h"] == wanted["wh"]) & first["conv_id"].eqNullSafe(wanted["wc"]), "left_semi")
    linked = quotes.join(first.select(F.col("conv_id").alias("fc"), F.col("h").alias("fh"), "source_turn"), (F.col("h") == F.col("fh")) & F.col("conv_id").eqNullSafe(F.col("fc")) & (F.col("source_turn") < F.col("turn")), "left")
    linked = cut(linked.select("conv_id", "turn", "uid", "nth", "level", "h", "lines", "source_turn"))
    lost = linked.where("source_turn IS NULL AND lines > 1 AND turn IS NOT NULL")
    if not lost.isEmpty():
        part = lost.select(F.col("conv_id").alias("pc"), F.col("h").alias("ph"), "lines").distinct()
        found = part_of(parsed, part).withColumnRenamed("turn", "part_turn")
        linked = linked.join(found, (F.col("h") == F.col("ph")) & F.col("conv_id").eqNullSafe(F.col("pc")) & F.col("source_turn").isNull() & (F.col("part_turn") < F.col("turn")), "left")
        linked = linked.withColumn("source_turn", F.coalesce("source_turn", "part_turn"))
    return linked.select("conv_id", "turn", "uid", "nth", "level", F.col("h").alias("passage_hash"), "source_turn")


def part_of(parsed: DataFrame, part: DataFrame) -> DataFrame:
    """(pc, ph, turn): the earliest turn of the conversation with the passage of so many lines among its own lines.

    Only windows of the lengths that the conversation's passages have are hashed. The lengths are dealt to PARTS
    parts of a conversation, so one that has a third of all messages is read by many tasks.
    """
    lengths = part.groupBy(F.col("pc").alias("lc")).agg(F.collect_set("lines").alias("_lengths"))
    lengths = lengths.withColumn("lp", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))))
    at = parsed.where("turn IS NOT NULL").select("conv_id", "turn", F.pmod("uid", F.lit(PARTS)).cast("int").alias("_part"), own_lines(F.col("clean")).alias("_own"))
    at = at.join(lengths, F.col("conv_id").eqNullSafe(F.col("lc")) & (F.col("_part") == F.col("lp")))
    at = at.select("conv_id", "turn", "_own", F.explode("_lengths").alias("_n")).where(F.col("_n") <= F.size("_own"))
    windows = F.transform(F.sequence(F.lit(1), F.size("_own") - F.col("_n") + 1), lambda i: F.xxhash64(F.array_join(F.slice("_own", i, F.col("_n")), " ")))
    first = at.select("conv_id", "turn", F.explode(F.array_distinct(windows)).alias("h")).groupBy("conv_id", "h").agg(F.min("turn").alias("turn"))
    wanted = part.select("pc", "ph").distinct()
    return first.join(wanted, (F.col("h") == F.col("ph")) & F.col("conv_id").eqNullSafe(F.col("pc"))).select("pc", "ph", "turn")


def _positions(messages: DataFrame) -> DataFrame:
    """Adds ``position``: how many messages of the conversation come before, by turn and then by ``uid``.

    Ranks add up from counts: of chunks of turns in a conversation, of parts of a turn in a chunk, and of rows in a
    part. So a conversation that has a third of all messages is ordered by many tasks.
    """
    at = messages.withColumn("_chunk", F.floor(F.coalesce("turn", F.lit(-1)) / TURNS)).withColumn("_part", F.floor((F.col("uid").cast("double") / 2.0**64 + 0.5) * PARTS))
    parts = at.groupBy("conv_id", "_chunk", "turn", "_part").agg(F.count(F.lit(1)).alias("n"))
    chunks = parts.groupBy("conv_id", "_chunk").agg(F.sum("n").alias("n"))
    ahead = lambda w: F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    chunks = chunks.select(F.col("conv_id").alias("cc"), F.col("_chunk").alias("ck"), ahead(Window.partitionBy("conv_id").orderBy("_chunk")).alias("c_before"))
    parts = parts.withColumn("p_before", ahead(Window.partitionBy("conv_id", "_chunk").orderBy(F.col("turn").asc_nulls_first(), "_part")))
    parts = parts.join(chunks, F.col("conv_id").eqNullSafe(F.col("cc")) & (F.col("_chunk") == F.col("ck")))
    parts = parts.select(F.col("conv_id").alias("pc"), F.col("turn").alias("pt"), F.col("_part").alias("pp"), (F.col("c_before") + F.col("p_before")).alias("before"))
    nth = F.row_number().over(Window.partitionBy("conv_id", "turn", "_part").orderBy("uid")) - 1
    at = at.withColumn("_nth", nth)
    out = at.join(parts, F.col("conv_id").eqNullSafe(F.col("pc")) & F.col("turn").eqNullSafe(F.col("pt")) & (F.col("_part") == F.col("pp")))
    return out.withColumn("position", (F.col("before") + F.col("_nth")).cast("long")).drop("_chunk", "_part", "_nth", "pc", "pt", "pp", "before")


def build_conversations(messages: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row per distinct message: conv_id, turn, role, content (no quotes), position, reply_to, n_quotes, n_linked,
    copies. Sorted by conversation and position they are the chat.

    ``reply_to`` is the turn of the latest message that a level-1 quote comes from; without one it is that of a
    deeper quote, and without any link the latest earlier turn of the conversation (null for its first). A reply always comes after what it answers.
    Repeated rows become one, and ``copies`` counts them. Null texts are empty; a null conv_id is a conversation of its
    own; null turns come first and link with nothing. Columns beyond the four named are dropped.
    """
    rows = messages.select(F.col(conv).alias("conv_id"), F.col(turn).cast("long").alias("turn"), F.col(role).alias("role"), F.col(text).alias("text"))
    rows = rows.groupBy("conv_id", "turn", "role", "text").agg(F.count(F.lit(1)).alias("copies"))
    rows = rows.withColumn("uid", F.xxhash64(F.coalesce("role", F.lit("")), F.coalesce("text", F.lit("")), F.col("role").isNull(), F.col("text").isNull()))
    parsed = cut(parse(rows).drop("text"))
    links = link_quotes(parsed)
    said = links.groupBy("conv_id", "turn", "uid").agg(F.count(F.lit(1)).alias("n_quotes"), F.count("source_turn").alias("n_linked"), F.max(F.when(F.col("level") == 1, F.col("source_turn"))).alias("near"), F.max("source_turn").alias("far"))
    said = said.select(F.col("conv_id").alias("sc"), F.col("turn").alias("st"), F.col("uid").alias("su"), "n_quotes", "n_linked", F.coalesce("near", "far").alias("quoted"))
    turns = parsed.select("conv_id", "turn").where("turn IS NOT NULL").distinct()
    turns = turns.withColumn("_chunk", F.floor(F.col("turn") / TURNS))
    # the turn before, in its chunk of turns or else the last one of an earlier chunk
    lasts = turns.groupBy("conv_id", "_chunk").agg(F.max("turn").alias("last"))
    lasts = lasts.select(F.col("conv_id").alias("lc"), F.col("_chunk").alias("lk"), F.lag("last").over(Window.partitionBy("conv_id").orderBy("_chunk")).alias("earlier"))
    turns = turns.withColumn("_lag", F.lag("turn").over(Window.partitionBy("conv_id", "_chunk").orderBy("turn")))
    turns = turns.join(lasts, F.col("conv_id").eqNullSafe(F.col("lc")) & (F.col("_chunk") == F.col("lk"))).select(F.col("conv_id").alias("tc"), F.col("turn").alias("tt"), F.coalesce("_lag", "earlier").alias("previous"))
    out = _positions(parsed.select("conv_id", "turn", "role", "uid", "copies", F.col("clean").alias("content")))
    out = out.join(said, F.col("conv_id").eqNullSafe(F.col("sc")) & F.col("turn").eqNullSafe(F.col("st")) & (F.col("uid") == F.col("su")), "left")
    out = out.join(turns, F.col("conv_id").eqNullSafe(F.col("tc")) & (F.col("turn") == F.col("tt")), "left")
    counted = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return out.select("conv_id", "turn", "role", "content", "position", F.coalesce("quoted", "previous").alias("reply_to"), counted("n_quotes"), counted("n_linked"), "copies")


def op9_chat(messages: DataFrame) -> DataFrame:
    return build_conversations(messages)


_NORMAL = r"trim(regexp_replace(lower({0}), '\s+', ' ', 'g'))"
#: For tables in which no two messages of a conversation have the same turn: ranks among those follow a hash. It neither
#: knows introducing lines inside quotes nor quotes of some lines that follow each other.
OP9_SQL = rf"""
WITH m AS (SELECT conv_id, turn, role, coalesce(text, '') AS text, count(*) AS copies FROM conversations GROUP BY conv_id, turn, role, text),
  q AS (SELECT *, regexp_matches(text, '(?m)^[ \t]*>') AS quoted FROM m),
  l AS (SELECT conv_id, turn, i, string_split_regex(text, '\r\n|\r|\n')[i] AS line FROM (SELECT *, unnest(range(1, len(string_split_regex(text, '\r\n|\r|\n')) + 1)) AS i FROM q WHERE quoted) x),
  v AS (SELECT conv_id, turn, i, length(regexp_replace(regexp_extract(line, '{QUOTE_MARKS}'), '[^>]', '', 'g')) AS level, regexp_replace(line, '{QUOTE_MARKS}[ \t]?', '') AS body FROM l),
  g AS (SELECT *, i - row_number() OVER (PARTITION BY conv_id, turn, level ORDER BY i) AS run FROM v),
  r AS (SELECT conv_id, turn, level, min(i) AS head, string_agg(body, chr(10) ORDER BY i) AS body FROM g GROUP BY conv_id, turn, level, run),
  c AS (SELECT conv_id, turn, regexp_replace(regexp_replace(string_agg(regexp_replace(body, '(?m){ATTRIBUTION}', '', 'g'), chr(10) ORDER BY head), '\n{{3,}}', chr(10) || chr(10), 'g'), '^\s+|\s+$', '', 'g') AS clean FROM r WHERE level = 0 GROUP BY conv_id, turn),
  w AS (SELECT q.conv_id, q.turn, q.role, q.copies, CASE WHEN quoted THEN coalesce(clean, '') ELSE text END AS content FROM q LEFT JOIN c ON q.conv_id = c.conv_id AND q.turn = c.turn),
  own AS (SELECT DISTINCT conv_id, turn, {_NORMAL.format("piece")} AS piece FROM (SELECT conv_id, turn, unnest(list_concat([content], string_split_regex(content, '\n[ \t]*\n'), string_split(content, chr(10)))) AS piece FROM w) x),
  first AS (SELECT conv_id, piece, min(turn) AS source FROM own WHERE piece <> '' GROUP BY conv_id, piece),
  p AS (SELECT r.conv_id, r.turn, r.level, f.source FROM (SELECT *, {_NORMAL.format("body")} AS piece FROM r WHERE level > 0) r LEFT JOIN first f ON f.conv_id = r.conv_id AND f.piece = r.piece AND f.source < r.turn WHERE r.piece <> ''),
  s AS (SELECT conv_id, turn, count(*) AS n_quotes, count(source) AS n_linked, coalesce(max(source) FILTER (WHERE level = 1), max(source)) AS quoted FROM p GROUP BY conv_id, turn)
SELECT w.conv_id, w.turn, w.role, w.content, row_number() OVER (PARTITION BY w.conv_id ORDER BY w.turn) - 1 AS position, coalesce(s.quoted, lag(w.turn) OVER (PARTITION BY w.conv_id ORDER BY w.turn)) AS reply_to, coalesce(n_quotes, 0) AS n_quotes, coalesce(n_linked, 0) AS n_linked, w.copies
FROM w LEFT JOIN s ON w.conv_id = s.conv_id AND w.turn = s.turn
"""
