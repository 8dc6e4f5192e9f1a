"""Quotation linking: conversations in reply order, without quotes. SQL functions only.

A line's quote level is the number of > marks that it starts with. Consecutive
lines of one level above zero are a quoted passage; an attribution line ("... wrote:")
just before a quote goes with it. Passages and, as what they may quote, the own
text of every message, its paragraphs and its lines are normalised (letter case,
blanks) and hashed. A passage links to the latest earlier message of the
conversation with that text; if none has the whole passage, its longest line may
link. A message replies to what its first passage of the lowest linked level
quotes; else to the message before it.

Latest earlier occurrences come from sorted runs (no pairs are made), cut by
blocks of turns, so that a hot conversation or a very common line spreads over
tasks; blocks hand on only their last turn.

Null texts stay null and quote nothing. Messages without turn have no parent,
depth or order and link to nothing; null conv_ids are one conversation. Rows with
the same conv_id and turn share depth, order (that of the first) and may have
different parents.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from plantrace.llm.common import stored, table

MARKS = r"^(?:[ \t]{0,3}>)+"
ATTRIBUTION = r"^\s*(?:On|Am|Le|El|At)\b.{0,200}\b(?:wrote|writes|schrieb|écrit|escribió)\s*:\s*$"
BLOCK = 1024


def plain(text: Column) -> Column:
    return F.trim(F.regexp_replace(F.lower(text), r"\s+", " "))


def parsed(text: Column) -> Column:
    """(level, line without marks) of each line."""
    def line(x):
        marks = F.regexp_extract(x, MARKS, 0)
        return F.struct(F.length(F.regexp_replace(marks, "[^>]", "")).alias("level"), F.regexp_replace(F.regexp_replace(x, MARKS, ""), "[\x01\x02]", "").alias("body"))

    return F.transform(F.split(text, r"\r?\n"), line)


def own_text(lines: Column) -> Column:
    """The lines at level 0 but for attributions before a quote, without blank lines at the ends."""
    following = lambda i: F.coalesce(F.get(lines, i + 1).level, F.lit(0))
    kept = F.filter(lines, lambda x, i: (x.level == 0) & ~((following(i) > 0) & x.body.rlike(ATTRIBUTION)))
    return F.regexp_replace(F.regexp_replace(F.array_join(F.transform(kept, lambda x: x.body), "\n"), r"^\s*\n", ""), r"\s+$", "")


def passages(lines: Column) -> Column:
    """(level, text) of each quoted passage."""
    def step(x, i):
        same = F.get(lines, i - 1).level == x.level
        return F.concat(F.when(F.coalesce(same, F.lit(False)), F.lit("\n")).otherwise(F.concat(F.lit("\x01"), x.level.cast("string"), F.lit("\x02"))), x.body)

    runs = F.split(F.array_join(F.transform(lines, step), ""), "\x01")
    as_pair = F.transform(F.filter(runs, lambda r: r != ""), lambda r: F.struct(F.substring_index(r, "\x02", 1).cast("int").alias("level"), F.substring_index(r, "\x02", -1).alias("text")))
    return F.filter(as_pair, lambda p: (p.level > 0) & (plain(p.text) != ""))


def latest_before(asked: DataFrame, have: DataFrame, keys: list[str], turn: str = "turn") -> DataFrame:
    """The rows of `asked` with `before`: the greatest lower turn of a row of `have` with equal keys."""
    block = F.floor(F.col(turn) / BLOCK)
    rows = asked.withColumn("_had", F.lit(0)).unionByName(have.select(*keys, turn, F.lit(1).alias("_had")), allowMissingColumns=True).withColumn("_block", block)
    within = Window.partitionBy(*keys, "_block").orderBy(turn, "_had").rowsBetween(Window.unboundedPreceding, -1)
    found = rows.withColumn("_near", F.max(F.when(F.col("_had") == 1, F.col(turn))).over(within)).where("_had = 0")
    # the last turn of each block, and the blocks that somebody asks from; they see the blocks before them
    ends = have.select(*keys, block.alias("_block"), F.col(turn).alias("_last")).unionByName(asked.select(*keys, block.alias("_block")), allowMissingColumns=True).groupBy(*keys, "_block").agg(F.max("_last").alias("_last"))
    earlier = Window.partitionBy(*keys).orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.withColumn("_far", F.max("_last").over(earlier)).where("_far is not null").select(*keys, "_block", "_far")
    return found.join(carried, [*keys, "_block"], "left").select(*asked.columns, F.coalesce("_near", "_far").alias("before"))


def link(messages: DataFrame, conversation: str = "conv_id", turn: str = "turn", text: str = "text") -> DataFrame:
    """messages with reply (own text), n_quotes, n_linked, parent_turn, linked_by
    (quote, previous or null), reply_depth and reply_order (from 0, gapless in the order of turns)."""
    added = ["reply", "n_quotes", "n_linked", "parent_turn", "linked_by", "reply_depth", "reply_order"]
    columns = [c for c in messages.columns if c not in added]
    lines = parsed(F.col(text))
    base = messages.select(*columns, F.struct(F.col(conversation)).alias("_c"), F.col(turn).alias("_t"), lines.alias("_lines"))
    base = base.select(*columns, "_c", "_t", own_text(F.col("_lines")).alias("reply"), F.coalesce(passages(F.col("_lines")), F.array().cast("array<struct<level:int,text:string>>")).alias("_quotes"))
    tried = stored(attempts(base))
    turns = stored(messages.select(F.struct(F.col(conversation)).alias("_c"), F.col(turn).alias("_t")).where("_t is not null").distinct())
    # each step is stored before the next is planned: the driver keeps the tasks of one step at a time
    linked = stored(ordered(turns))
    if tried.isEmpty():  # nobody quotes
        linked = linked.select("*", F.lit(None).cast(turns.schema["_t"].dataType).alias("_to"), F.lit(0).cast("long").alias("n_linked"))
    else:
        linked = linked.join(stored(parents(base, tried)), ["_c", "_t"], "left")
    edges = stored(linked.select("_c", "_t", F.coalesce("_to", "before").alias("parent_turn"), F.when(F.col("_to").isNotNull(), "quote").when(F.col("before").isNotNull(), "previous").alias("linked_by"), F.coalesce("n_linked", F.lit(0)).cast("long").alias("n_linked"), "reply_order"))
    known = edges.join(depths(edges.select("_c", "_t", "parent_turn", "reply_order")), ["_c", "_t"])
    out = base.join(known, ["_c", "_t"], "left")
    return out.select(*columns, "reply", F.size("_quotes").cast("long").alias("n_quotes"), F.coalesce("n_linked", F.lit(0)).cast("long").alias("n_linked"), "parent_turn", "linked_by", "reply_depth", "reply_order")


def attempts(base: DataFrame) -> DataFrame:
    """(_c, _t, place, level, rank, hash, norm) of each passage: rank 0 is the whole passage, 1 its longest line."""
    longest = lambda q: F.array_max(F.transform(F.split(q.text, "\n"), lambda x: F.struct(F.length(plain(x)).alias("n"), plain(x).alias("x")))).x
    quoted = base.where("_t is not null and size(_quotes) > 0").select("_c", "_t", F.posexplode("_quotes").alias("place", "q"))
    norms = quoted.select("_c", "_t", "place", F.col("q.level").alias("level"), F.posexplode(F.array(plain(F.col("q.text")), longest(F.col("q")))).alias("rank", "norm"))
    return norms.select("_c", "_t", "place", "level", "rank", F.xxhash64("norm").alias("hash"), F.sha2("norm", 256).alias("norm")).distinct()


def parents(base: DataFrame, tried: DataFrame) -> DataFrame:
    """(_c, _t, _to, n_linked) of the messages of which a passage is found in an earlier one."""
    keys = ["_c", "hash", "norm"]
    fragments = F.array_distinct(F.filter(F.concat(F.array(plain(F.col("reply"))), F.transform(F.split("reply", r"\n\s*\n"), plain), F.transform(F.split("reply", "\n"), plain)), lambda x: x != ""))
    have = base.where("_t is not null and reply is not null").select("_c", "_t", F.explode(fragments).alias("norm")).select("_c", "_t", F.xxhash64("norm").alias("hash"), F.sha2("norm", 256).alias("norm"))
    have = stored(have.join(tried.select(*keys).distinct(), keys, "left_semi").distinct())  # what somebody quotes
    found = latest_before(tried, have, keys, "_t").where("before is not null")
    best = found.groupBy("_c", "_t").agg(F.min(F.struct("level", "place", "rank", F.col("before").alias("to"))).alias("p"), F.size(F.collect_set(F.struct("level", "place"))).alias("n_linked"))
    return best.select("_c", "_t", F.col("p.to").alias("_to"), "n_linked")


def ordered(rows: DataFrame) -> DataFrame:
    """Distinct (_c, _t) with reply_order and `before`, the turn before: blocks of turns are counted first, so no task sorts a whole conversation."""
    block = F.floor(F.col("_t") / BLOCK)
    rows = rows.withColumn("_block", block)
    earlier = Window.partitionBy("_c").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    starts = rows.groupBy("_c", "_block").agg(F.count("*").alias("n"), F.max("_t").alias("_last")).select("_c", "_block", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("_start"), F.max("_last").over(earlier).alias("_far"))
    within = Window.partitionBy("_c", "_block").orderBy("_t")
    inside = rows.select("*", (F.row_number().over(within) - 1).alias("_n"), F.lag("_t").over(within).alias("_near"))
    return inside.join(starts, ["_c", "_block"]).select("_c", "_t", F.coalesce("_near", "_far").alias("before"), (F.col("_start") + F.col("_n")).alias("reply_order"))


def climbed(edges: DataFrame) -> DataFrame:
    """(_c, _t, to, d): the first ancestor outside the message's block of reply_order, or null, and the number of steps to it or to the root."""
    kind = edges.schema["_t"].dataType.simpleString()
    blocks = edges.groupBy("_c", F.floor(F.col("reply_order") / BLOCK)).agg(F.sort_array(F.collect_list(F.struct("_t", F.col("parent_turn").alias("to")))).alias("_rows"))
    blocks = blocks.select("_c", "_rows", F.transform("_rows", lambda x: x._t).alias("_t"))
    placed = blocks.select("_c", "_t", F.transform("_rows", lambda x: F.struct(x.to.alias("to"), F.coalesce(F.array_position("_t", x.to), F.lit(0)).cast("int").alias("at"))).alias("_rows"))

    def step(seen, x):  # parents come before their replies
        up = F.get(seen, x["at"] - 1)
        own = F.struct(x.to.alias("to"), F.when(x.to.isNull(), 0).otherwise(1).cast("long").alias("d"))
        return F.concat(seen, F.array(F.when(up.isNotNull(), F.struct(up.to.alias("to"), (up.d + 1).alias("d"))).otherwise(own)))

    ends = F.aggregate("_rows", F.array().cast(f"array<struct<to:{kind},d:bigint>>"), step)
    return placed.select("_c", F.explode(F.arrays_zip("_t", ends.alias("_end"))).alias("x")).select("_c", "x._t", "x._end.to", "x._end.d")


def depths(edges: DataFrame) -> DataFrame:
    """(_c, _t, reply_depth): the number of ancestors, those within a block first, then by pointer doubling; a chain through n blocks takes log2(n) rounds."""
    done = F.col("to").isNull()
    now = climbed(edges)
    while True:
        now = stored(now)
        if now.where(~done).isEmpty():
            return now.select("_c", "_t", F.col("d").alias("reply_depth"))
        up = now.select("_c", F.col("_t").alias("to"), F.col("to").alias("_next"), F.col("d").alias("_d"))
        far = now.where(~done).join(up, ["_c", "to"], "left").select("_c", "_t", F.col("_next").alias("to"), (F.col("d") + F.coalesce("_d", F.lit(0))).alias("d"))
        now = now.where(done).unionByName(far)


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link(table(spark, sf_dir, "conversations")).drop("text")
