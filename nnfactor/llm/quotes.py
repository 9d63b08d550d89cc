"""Quotation linking of conversations, in DataFrame operations only.

A line's quote level is the number of `>` that open it. Lines in a row with one
level and no blank line between are a passage; its words are normalised (letters
in lower case, white space to single blanks). A passage is hashed as a whole, by
its lines, and by the sentences of both, so that a reply may quote a part of a paragraph
or answer between its halves. These units of quoted passages are joined, by
conversation and hash, to the latest earlier message that has the unit among its
own words (level 0). Units shorter than MIN_CHARS link only if a single message
of the conversation says them.

A message replies to the message that its outermost linked quotes come from:
of several, the one with the most quoted characters over all units, then the
latest. Replies form trees; a message that links to none opens a thread. The
position of a message in its thread is its place in reply order, where each
message is followed by its replies by turn, each with its own replies.

The latest earlier message and the next reply are found in blocks of turns and
over blocks, threads by pointer doubling, and positions by doubling along the
tour that enters and leaves every message; so neither a long conversation nor a
passage that many messages share is gathered in one task.

Cases: null text has no passage and null body; a null conversation or turn links
with nothing and is its own thread; rows that repeat (conv_id, turn) share links,
reply and position, and each is returned; of messages with several texts under
one turn all passages count; ties in characters go to the later message; an
empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from nnfactor.llm.durable import checkpoint, load

MIN_CHARS, BLOCK = 12, 4096
_MARK = r"^[ \t]*(?:>[ \t]*)+"
_BLANK = r"[\x20\x09-\x0D]+"
_KEY = ["conv_id", "hash"]


def passages(messages: DataFrame) -> DataFrame:
    """conv_id, turn, level, passage (its name), and hash and chars of each of its units, for distinct messages."""
    messages = messages.where("conv_id is not null and turn is not null and text is not null").select("conv_id", "turn", "text").distinct()
    lines = messages.select("conv_id", "turn", F.posexplode(F.split("text", "\n")).alias("at", "line"), F.md5(F.col("text").cast("binary")).alias("m"))
    mark = F.regexp_extract("line", _MARK, 0)
    lines = lines.select("conv_id", "turn", "m", "at", F.length(F.regexp_replace(mark, "[^>]", "")).alias("level"), F.trim(F.regexp_replace(F.lower(F.regexp_replace("line", _MARK, "")), _BLANK, " ")).alias("words"))
    whole = W.partitionBy("conv_id", "turn", "m").orderBy("at")
    fresh = (F.col("words") == "") | F.coalesce(F.lag("level").over(whole) != F.col("level"), F.lit(True))
    lines = lines.withColumn("block", F.sum(F.when(fresh, 1).otherwise(0)).over(whole)).where("words <> ''")
    own = F.transform(F.array_sort(F.collect_list(F.struct("at", "words"))), lambda x: x["words"])
    blocks = lines.groupBy("conv_id", "turn", "m", "level", "block").agg(own.alias("lines"))
    joined = F.array_join("lines", " ")
    sentences = lambda text: F.split(F.regexp_replace(text, "([.!?]) ", "$1\n"), "\n")
    units = F.array_distinct(F.concat(F.array(joined), "lines", sentences(joined), F.flatten(F.transform("lines", sentences))))
    each = blocks.select("conv_id", "turn", "level", F.concat_ws("|", "m", "block").alias("passage"), F.explode(units).alias("unit"))
    return each.select("conv_id", "turn", "level", "passage", F.md5(F.col("unit").cast("binary")).alias("hash"), F.length("unit").cast("long").alias("chars"))


def _block(turn: str):
    return F.floor(F.col(turn) / BLOCK)


def latest_source(found: DataFrame) -> DataFrame:
    """Units of quoted passages with source: the latest earlier turn that says them."""
    said, asked = found.where("level = 0"), found.where("level > 0")
    single = said.where(F.col("chars") < MIN_CHARS).groupBy(*_KEY).agg(F.min("turn").alias("turn"), F.max("turn").alias("last")).where("turn = last")
    own = said.where(F.col("chars") >= MIN_CHARS).select(*_KEY, "turn").distinct().unionByName(single.select(*_KEY, "turn")).withColumn("said", F.col("turn"))
    quoted = asked.select(*_KEY, "turn").distinct().withColumn("said", F.lit(None).cast("long"))
    # only units that are both said and quoted can link
    both = own.join(quoted.select(*_KEY).distinct(), _KEY, "left_semi").unionByName(quoted.join(own.select(*_KEY).distinct(), _KEY, "left_semi")).withColumn("b", _block("turn"))
    both = checkpoint(both)
    inside = F.max("said").over(W.partitionBy(*_KEY, "b").orderBy("turn").rangeBetween(W.unboundedPreceding, -1))
    blocks = both.groupBy(*_KEY, "b").agg(F.max("said").alias("top"))
    blocks = blocks.withColumn("prior", F.max("top").over(W.partitionBy(*_KEY).orderBy("b").rowsBetween(W.unboundedPreceding, -1))).select(*_KEY, "b", "prior")
    linked = both.withColumn("near", inside).where("said is null").join(blocks, [*_KEY, "b"]).select(*_KEY, "turn", F.coalesce("near", "prior").alias("source")).where("source is not null")
    return asked.join(linked, [*_KEY, "turn"])


def parents(linked: DataFrame) -> DataFrame:
    """conv_id, turn, reply_to and n_linked (passages) of each message with a linked quote."""
    each = linked.groupBy("conv_id", "turn", "level", "source").agg(F.sum("chars").alias("chars"))
    best = F.max(F.struct((-F.col("level")).alias("level"), "chars", "source"))
    n = linked.select("conv_id", "turn", "passage").distinct().groupBy("conv_id", "turn").agg(F.count("*").alias("n_linked"))
    return each.groupBy("conv_id", "turn").agg(best.getField("source").alias("reply_to")).join(n, ["conv_id", "turn"])


def threads(replies: DataFrame) -> DataFrame:
    """conv_id, turn, thread (turn of the tree's root) and depth, for each message that replies."""
    now = checkpoint(replies.select("conv_id", "turn", F.col("reply_to").alias("thread"), F.lit(1).cast("long").alias("depth")))
    while True:
        up = now.select("conv_id", F.col("turn").alias("thread"), F.col("thread").alias("next"), F.col("depth").alias("more"))
        jumped = checkpoint(now.join(up, ["conv_id", "thread"], "left"))
        if jumped.where("next is not null").isEmpty():
            return now
        now = jumped.select("conv_id", "turn", F.coalesce("next", "thread").alias("thread"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth"))


def positions(replies: DataFrame, trees: DataFrame) -> DataFrame:
    """conv_id, turn and position (from 1) in reply order of each message that replies; a root has position 0.

    The tour enters a message, then its replies by turn, and leaves it. How many
    messages it enters from a place to its end, found by doubling, tells the order.
    """
    edges = replies.select("conv_id", "turn", "reply_to").withColumn("b", _block("turn"))
    group = ["conv_id", "reply_to"]
    firsts = edges.groupBy(*group, "b").agg(F.min("turn").alias("low"))
    after = firsts.withColumn("after", F.lead("low").over(W.partitionBy(*group).orderBy("b"))).select(*group, "b", "after")
    beside = edges.withColumn("next", F.lead("turn").over(W.partitionBy(*group, "b").orderBy("turn"))).join(after, [*group, "b"])
    beside = beside.select("conv_id", "turn", "reply_to", F.coalesce("next", "after").alias("sibling"))
    child = edges.groupBy("conv_id", F.col("reply_to").alias("turn")).agg(F.min("turn").alias("child"))
    every = beside.join(child, ["conv_id", "turn"], "full")  # roots have children alone
    enter, leave = lambda c: F.struct(F.col(c).alias("turn"), F.lit(0).alias("side")), lambda c: F.struct(F.col(c).alias("turn"), F.lit(1).alias("side"))
    ways = F.array(
        F.struct(enter("turn").alias("at"), F.when(F.col("child").isNotNull(), enter("child")).otherwise(leave("turn")).alias("to"), F.lit(1).cast("long").alias("n")),
        F.struct(leave("turn").alias("at"), F.when(F.col("sibling").isNotNull(), enter("sibling")).when(F.col("reply_to").isNotNull(), leave("reply_to")).alias("to"), F.lit(0).cast("long").alias("n")),
    )
    now = checkpoint(every.select("conv_id", F.explode(ways).alias("w")).select("conv_id", "w.at", "w.to", "w.n"))
    while not now.where("to is not null").isEmpty():
        up = now.select("conv_id", F.col("at").alias("to"), F.col("to").alias("beyond"), F.col("n").alias("more"))
        now = checkpoint(now.join(up, ["conv_id", "to"], "left").select("conv_id", "at", F.col("beyond").alias("to"), (F.col("n") + F.coalesce("more", F.lit(0))).alias("n")))
    left = now.where("at.side = 0").select("conv_id", F.col("at.turn").alias("turn"), "n")
    whole = left.select("conv_id", F.col("turn").alias("thread"), F.col("n").alias("size"))
    return left.join(trees.select("conv_id", "turn", "thread"), ["conv_id", "turn"]).join(whole, ["conv_id", "thread"]).select("conv_id", "turn", (F.col("size") - F.col("n")).alias("position"))


def link_quotes(messages: DataFrame) -> DataFrame:
    """Per row: conv_id, turn, role, thread, depth, position, reply_to, n_quotes, n_linked and body (text without quoted lines)."""
    rows = messages.selectExpr("cast(conv_id as long) conv_id", "cast(turn as long) turn", "role", "text")
    found = checkpoint(passages(rows))
    replies = checkpoint(parents(latest_source(found)))
    key = ["conv_id", "turn"]
    quotes = found.where("level > 0").select(*key, "passage").distinct().groupBy(*key).agg(F.count("*").alias("n_quotes"))
    trees = threads(replies)
    facts = quotes.join(replies, key, "left").join(trees, key, "left").join(positions(replies, trees), key, "left")
    body = F.trim(F.array_join(F.filter(F.split("text", "\n"), lambda x: ~x.rlike(_MARK)), "\n"))
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return rows.join(facts, key, "left").select("conv_id", "turn", "role", F.coalesce("thread", "turn").alias("thread"), zero("depth"), zero("position"), "reply_to", zero("n_quotes"), zero("n_linked"), body.alias("body"))


def op1_quote_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link_quotes(load(spark, sf_dir, "conversations"))


OP1_SQL = r"""
with recursive lines as (
  select conv_id, turn, md5(text) m, unnest(string_split(text, chr(10))) line, unnest(range(len(string_split(text, chr(10))))) pos
  from (select distinct conv_id, turn, text from conversations where conv_id is not null and turn is not null and text is not null)),
marked as (
  select conv_id, turn, m, pos, length(regexp_replace(regexp_extract(line, '^[ \t]*(?:>[ \t]*)+'), '[^>]', '', 'g')) level,
    trim(regexp_replace(lower(regexp_replace(line, '^[ \t]*(?:>[ \t]*)+', '')), '[\x20\x09-\x0D]+', ' ', 'g')) words
  from lines),
flagged as (
  select *, case when words = '' or coalesce(lag(level) over (partition by conv_id, turn, m order by pos) <> level, true) then 1 else 0 end fresh from marked),
blocked as (select *, sum(fresh) over (partition by conv_id, turn, m order by pos) block from flagged),
joined as (
  select conv_id, turn, m, level, block, string_agg(words, ' ' order by pos) whole, list(words order by pos) own from blocked where words <> '' group by all),
units as (
  select conv_id, turn, level, m || '|' || block passage,
    unnest(list_distinct(list_concat([whole], own, string_split(regexp_replace(whole, '([.!?]) ', '\1' || chr(10), 'g'), chr(10)),
      flatten(list_transform(own, lambda x: string_split(regexp_replace(x, '([.!?]) ', '\1' || chr(10), 'g'), chr(10))))))) unit from joined),
found as (select conv_id, turn, level, passage, md5(unit) hash, length(unit) chars from units),
single as (select conv_id, hash from found where level = 0 and chars < 12 group by conv_id, hash having min(turn) = max(turn)),
said as (
  select distinct conv_id, hash, turn from found f where level = 0 and (chars >= 12 or exists (select 1 from single s where s.conv_id = f.conv_id and s.hash = f.hash))),
linked as (
  select q.conv_id, q.turn, q.level, q.passage, q.hash, q.chars, max(o.turn) source
  from (select * from found where level > 0) q join said o on o.conv_id = q.conv_id and o.hash = q.hash and o.turn < q.turn
  group by all),
each_ as (select conv_id, turn, level, source, sum(chars) chars from linked group by all),
counted as (select conv_id, turn, count(distinct passage) n_linked from linked group by all),
replies as (select conv_id, turn, max({'a': -level, 'b': chars, 'c': source}).c reply_to, any_value(n_linked) n_linked from
  (select * from each_ join counted using (conv_id, turn)) group by conv_id, turn),
climb as (
  select conv_id, turn, reply_to thread, 1 depth from replies
  union all
  select c.conv_id, c.turn, r.reply_to, depth + 1 from climb c join replies r on r.conv_id = c.conv_id and r.turn = c.thread),
roots as (select conv_id, turn, min(thread) thread, max(depth) depth from climb group by all),
paths as (
  select distinct r.conv_id, r.reply_to turn, r.reply_to thread, [r.reply_to] path from replies r anti join replies q on q.conv_id = r.conv_id and q.turn = r.reply_to
  union all
  select r.conv_id, r.turn, p.thread, list_append(p.path, r.turn) from paths p join replies r on r.conv_id = p.conv_id and r.reply_to = p.turn),
places as (select conv_id, turn, row_number() over (partition by conv_id, thread order by path) - 1 position from paths),
quotes as (select conv_id, turn, count(distinct passage) n_quotes from found where level > 0 group by all)
select c.conv_id, c.turn, c.role, coalesce(t.thread, c.turn) thread, cast(coalesce(depth, 0) as bigint) depth, cast(coalesce(p.position, 0) as bigint) "position", r.reply_to,
  cast(coalesce(n_quotes, 0) as bigint) n_quotes, cast(coalesce(n_linked, 0) as bigint) n_linked,
  trim(array_to_string(list_filter(string_split(text, chr(10)), lambda x: not regexp_matches(x, '^[ \t]*(?:>[ \t]*)+')), chr(10))) body
from conversations c left join replies r on r.conv_id = c.conv_id and r.turn = c.turn
  left join roots t on t.conv_id = c.conv_id and t.turn = c.turn left join quotes q on q.conv_id = c.conv_id and q.turn = c.turn
  left join places p on p.conv_id = c.conv_id and p.turn = c.turn
"""
