"""Chat formatting by quotation linking, in DataFrame functions alone.

A message's lines carry quote levels (leading ``>`` marks).  Runs of non-blank lines of one level are
passages; a passage is normalised (white space folded, so that re-wrapped quotes still match; A-Z
lower-cased) and hashed.  A passage quoted at level one or deeper is joined to the first message of
its conversation that wrote it unquoted; a message replies to the match of its shallowest level, the
latest one if several.  Conversations come out ordered by thread (the message that opened it) and turn,
each message without its quotes.

The passages of a text are found inside one row: every line that starts a passage gets a marker and
the text is split at the markers, so no line leaves its message.  Originals are folded to one row per
conversation and hash before the join.  Threads are resolved by pointer doubling over the linked
messages only.  Positions come from counts of key ranges, so a long conversation is not one sort.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._support import materialise

MARK = r"^[\x20\x09]*>[\x20\x09>]*"
SPACE = r"[\x20\x09-\x0D]+"
WROTE = r"^On .+ wrote:[\x20\x09]*$"
#: Turns (and thread openers) per range of a conversation's positions.
RANGE = 256
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def line_level(line: Column) -> Column:
    return F.length(F.regexp_replace(F.regexp_extract(line, MARK, 0), r"[\x20\x09]", ""))


def passages(text: Column) -> Column:
    """array of (level, norm): the text's passages in order; white space folded, A-Z lower-cased, blank ones left out."""
    lines = F.split(F.translate(text, "\x01\x02\r", "  "), "\n")
    lines = F.transform(lines, lambda x: F.struct(line_level(x).alias("level"), F.trim(F.regexp_replace(F.regexp_replace(x, MARK, ""), SPACE, " ")).alias("line")))
    lines = F.filter(lines, lambda x: ~((x["level"] == 0) & x["line"].rlike(WROTE)))

    def marked(x: Column, last: Column) -> Column:
        starts = (x["level"] != last["level"]) | (last["line"] == "")
        body = F.concat(x["level"].cast("string"), F.lit("\x01"), x["line"])
        return F.when(x["line"] == "", F.lit("")).when(starts, F.concat(F.lit("\x02"), body)).otherwise(F.concat(F.lit(" "), x["line"]))

    # Each line beside the one before it; the surplus last pair gives null, which the join leaves out.
    before = F.concat(F.array(F.struct(F.lit(-1).alias("level"), F.lit("").alias("line"))), lines)
    runs = F.filter(F.split(F.array_join(F.zip_with(lines, before, marked), ""), "\x02"), lambda p: p != "")
    return F.transform(runs, lambda p: F.struct(F.substring_index(p, "\x01", 1).cast("int").alias("level"), F.translate(F.substring_index(p, "\x01", -1), _UPPER, _LOWER).alias("norm")))


def own_text(text: Column) -> Column:
    """The text without quoted lines and the lines that introduce them; outer blank lines trimmed."""
    lines = F.filter(F.split(F.translate(text, "\r", ""), "\n"), lambda x: (line_level(x) == 0) & ~x.rlike(WROTE))
    return F.regexp_replace(F.array_join(lines, "\n"), r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "")


def reply_links(messages: DataFrame) -> DataFrame:
    """(conv_id, turn, parent_turn, n_linked) of the messages that quote an earlier one of their conversation."""
    each = messages.filter(F.col("conv_id").isNotNull() & F.col("turn").isNotNull()).select("conv_id", "turn", F.explode("passages").alias("p")).select(
        "conv_id", "turn", "p.level", F.md5("p.norm").alias("hash")
    )
    each = materialise(each, "passages")  # texts are parsed once for both sides of the join
    quoted = each.filter("level > 0").distinct()
    wrote = each.filter("level = 0").groupBy("conv_id", "hash").agg(F.min("turn").alias("origin"))
    found = quoted.join(wrote, ["conv_id", "hash"]).filter("origin < turn")
    best = F.min(F.struct("level", (-F.col("origin")).alias("back")))
    return found.groupBy("conv_id", "turn").agg(best.alias("best"), F.count_distinct("hash").alias("n_linked")).select("conv_id", "turn", (-F.col("best.back")).alias("parent_turn"), "n_linked")


def thread_roots(links: DataFrame, max_doublings: int = 40) -> DataFrame:
    """``links`` with the turn that opens the thread and the number of replies up to it."""
    now = materialise(links.select("conv_id", "turn", "parent_turn", "n_linked", F.col("parent_turn").alias("root_turn"), F.lit(1).cast("long").alias("depth")), "threads")
    for _ in range(max_doublings):
        up = now.select("conv_id", F.col("turn").alias("root_turn"), F.col("root_turn").alias("up"), F.col("depth").alias("more"))
        open_ = now.join(up, ["conv_id", "root_turn"], "left")
        if open_.filter("up is not null").isEmpty():
            break
        now = materialise(open_.select("conv_id", "turn", "parent_turn", "n_linked", F.coalesce("up", "root_turn").alias("root_turn"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth")), "threads")
    return now


def reply_ordered(df: DataFrame) -> DataFrame:
    """One row per message of ``df``: conv_id, turn, role, position, root_turn, parent_turn, depth, n_quotes, n_linked, body, formatted.

    ``position`` counts from 0 in each conversation by thread opener, turn, role and body; rows that share
    conversation and turn are parts of one message and share its links, fully equal rows are kept.  A null
    text is the empty one; null roles format as the empty role; messages with a null conversation or turn
    are never linked (a null conversation is still one group of positions, null turns come first).  Quotes
    that match no earlier message of the conversation are dropped from the body and counted in
    ``n_quotes`` only.  Texts of any length and lines without end are parsed whole, inside their row; an
    empty table gives no rows; other columns are not read.
    """
    text = F.coalesce("text", F.lit(""))
    messages = df.select("conv_id", "turn", "role", own_text(text).alias("body"), passages(text).alias("passages"))
    links = reply_links(df.select("conv_id", "turn", passages(text).alias("passages")))
    threads = thread_roots(links)
    n_quotes = F.size(F.filter("passages", lambda p: p["level"] > 0))
    placed = messages.withColumn("n_quotes", n_quotes.cast("long")).drop("passages").join(threads, ["conv_id", "turn"], "left")
    placed = placed.select(
        "conv_id", "turn", "role", "body", "n_quotes", F.coalesce("root_turn", "turn").alias("root_turn"), "parent_turn",
        F.coalesce("depth", F.lit(0)).cast("long").alias("depth"), F.coalesce("n_linked", F.lit(0)).cast("long").alias("n_linked"),
    )
    area = [F.coalesce(F.floor(F.col(c) / RANGE), F.lit(-(2**53))).cast("long").alias(a) for c, a in (("root_turn", "opener_area"), ("turn", "turn_area"))]
    # Order by (opener, turn): whole openers' ranges first, then inside one range of openers each opener by itself.
    placed = placed.select("*", *area)
    counts = placed.groupBy("conv_id", "opener_area", "root_turn", "turn_area").agg(F.count("*").alias("n"))
    before = Window.partitionBy("conv_id").orderBy("opener_area").rowsBetween(Window.unboundedPreceding, -1)
    areas = counts.groupBy("conv_id", "opener_area").agg(F.sum("n").alias("n")).withColumn("base", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    within = Window.partitionBy("conv_id", "opener_area").orderBy("root_turn", "turn_area").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.withColumn("start", F.coalesce(F.sum("n").over(within), F.lit(0))).drop("n")
    same = lambda a, b, names: [a[c].eqNullSafe(b[c]) for c in names]
    starts = starts.join(areas, same(starts, areas, ["conv_id", "opener_area"])).select(starts["*"], (F.col("start") + F.col("base")).alias("offset")).drop("start")
    order = Window.partitionBy("conv_id", "opener_area", "root_turn", "turn_area").orderBy("turn", "role", "body")
    ranked = placed.withColumn("row", F.row_number().over(order) - 1)
    out = ranked.join(starts, same(ranked, starts, ["conv_id", "opener_area", "root_turn", "turn_area"])).select(ranked["*"], "offset")
    formatted = F.concat(F.lit("<|"), F.coalesce("role", F.lit("")), F.lit("|>\n"), F.col("body"), F.lit("\n<|end|>"))
    return out.select("conv_id", "turn", "role", (F.col("offset") + F.col("row")).alias("position"), "root_turn", "parent_turn", "depth", "n_quotes", "n_linked", "body", formatted.alias("formatted"))
