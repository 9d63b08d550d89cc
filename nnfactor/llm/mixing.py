"""Mixing sources to target weights by Pareto order sampling, in DataFrame operations only.

Sources get shares of all words by weight; a source's target stops at
`MOST_COPIES` times its size, and what is over goes to the others by weight
until no target is above (a round of sums over all sources for each time that
some fill up). Sources are numbered in code point order by ranges, so neither
step puts all sources into one task.

Within a source a document is due so many copies on average: more for longer
ones (length classes of weight 2, 3 and 4), at most MOST_COPIES, together the
target. Whole copies are certain; the rest of each is its inclusion
probability p. Pareto order sampling ranks documents by the odds of a random
number over the odds of p, and takes them from the smallest on as long as they
fit into the source's missing words (a fixed-size sample, in words). Of the
documents after that edge, the one whose size is nearest to what still lacks
fills the gap if that brings the source nearer to its target.

The edge is found without ordering a source: words are summed over fine bins of
the rank, then over finer bins of the edge's bin, and only rows of that bin are
ordered. Random numbers are hashes of doc_id, so reruns agree.

Cases: null text has size 0 and is never taken; a null source is one source,
last in order; ties in rank are broken by doc_id and size; rows that repeat an
id share a random number, and equal rows are taken or left together; without words all
targets are 0; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window as W, functions as F

from nnfactor.llm.durable import checkpoint, load

MOST_COPIES = 3
#: Bins of the rank, on each of two levels.
BINS = 4096
#: Sources whose rows may be broadcast; more are joined by shuffle.
MOST_BROADCAST = 100_000


def _by_source(rows: DataFrame, few: DataFrame, how: str = "inner") -> DataFrame:
    """rows joined with a checkpointed row for each source, in column s."""
    small = few.count() <= MOST_BROADCAST
    few = few.alias("few")
    return rows.alias("rows").join(F.broadcast(few) if small else few, F.expr("rows.source <=> few.s"), how)


def _size(text: str) -> Column:
    """Words of a text."""
    return F.expr(rf"cast(coalesce(regexp_count({text}, r'[^\x20\x09-\x0D]+'), 0) as long)")


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source and size (words) of each row."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), _size("text").alias("size"))


def numbered(by: DataFrame) -> DataFrame:
    """Adds place (from 0) to rows with distinct sources, in code point order, null last."""
    order = F.col("source").asc_nulls_last()
    rows = by.repartitionByRange(order).sortWithinPartitions(order).withColumn("at", F.monotonically_increasing_id())
    rows = checkpoint(rows.withColumn("task", F.shiftright("at", 33)).withColumn("at", F.col("at").bitwiseAND((1 << 33) - 1)))
    sizes = rows.groupBy("task").agg(F.count("*").alias("n"))  # a row for each task
    before = F.coalesce(F.sum("n").over(W.orderBy("task").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return rows.join(F.broadcast(sizes.select("task", before.alias("before"))), "task").withColumn("place", F.col("before") + F.col("at")).drop("task", "at", "before")


def targets(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """source, source_size, target. Weights repeat over the sources in code point order, null last."""
    by = numbered(sizes.groupBy("source").agg(F.sum("size").alias("source_size")))
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.col("place") % len(weights) + 1).cast("int"))
    by = checkpoint(by.select("source", "source_size", weight.alias("w"), (F.lit(float(MOST_COPIES)) * F.col("source_size")).alias("cap")))
    level = 0.0
    while True:
        over = F.col("cap") < F.col("w") * F.lit(level)
        found = by.agg(F.sum("source_size").alias("all"), F.sum(F.when(over, F.col("cap"))).alias("full"), F.sum(F.when(~over, F.col("w"))).alias("w")).first()
        total = float(found["all"] or 0)
        now = (total - (found.full or 0.0)) / found.w if found.w else float("inf")
        if now == level:
            break
        level = now
    return by.select("source", "source_size", F.least("cap", F.col("w") * F.lit(level)).alias("target"))


def rates(sizes: DataFrame, goal: DataFrame) -> DataFrame:
    """s (source), source_size, target and rate: copies due for each unit of a document's length weight."""
    g = _weight()
    parts = sizes.groupBy("source").agg(*(F.sum(F.when(g == w, F.col("size")).otherwise(0)).cast("double").alias(f"s{w}") for w in (2, 3, 4)))
    # the longest classes reach MOST_COPIES first
    k, t = float(MOST_COPIES), F.col("target")
    safe = lambda x, y: F.when(y > 0, x / y).otherwise(0.0)
    r0 = safe(t, 2 * F.col("s2") + 3 * F.col("s3") + 4 * F.col("s4"))
    r1 = safe(t - k * F.col("s4"), 2 * F.col("s2") + 3 * F.col("s3"))
    r2 = safe(t - k * (F.col("s3") + F.col("s4")), 2 * F.col("s2"))
    rate = F.when(4 * r0 <= k, r0).when(3 * r1 <= k, F.greatest(r1, F.lit(k / 4))).otherwise(F.greatest(r2, F.lit(k / 3)))
    return goal.alias("goal").join(parts.alias("parts"), F.expr("goal.source <=> parts.source")).select(F.col("goal.source").alias("s"), "source_size", "target", rate.alias("rate"))


def _weight() -> Column:
    """Weight of a document by its length class."""
    return F.when(F.col("size") < 64, 2.0).when(F.col("size") < 512, 3.0).otherwise(4.0)


def _due(rows: DataFrame, seed: str) -> DataFrame:
    """Adds whole (certain copies), p (probability of one more) and rank to rows with doc_id, size and rate."""
    rows = rows.withColumn("due", F.least(F.lit(float(MOST_COPIES)), F.col("rate") * _weight()))
    rows = rows.withColumn("whole", F.floor("due")).withColumn("p", F.col("due") - F.col("whole"))
    u = (F.conv(F.substring(F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(f"|{seed}")).cast("binary")), 1, 13), 16, 10).cast("long") + F.lit(0.5)) / F.lit(float(1 << 52))
    # odds of u over odds of p, mapped to (0, 1) in the same order
    a, b = u * (1 - F.col("p")), (1 - u) * F.col("p")
    return rows.withColumn("rank", F.when((F.col("p") > 0) & (F.col("size") > 0), a / (a + b)))


_ORDER = ("rank", "doc_id", "size")


def _taken() -> Column:
    return F.coalesce((F.col("rank") < F.col("low")) | (F.struct(*_ORDER) <= F.col("last")), F.lit(False))


def plan(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3), seed: str = "mix") -> DataFrame:
    """For each source (s) its sizes, target and rate, and the edge of its sample: low, last and fill."""
    rate = checkpoint(rates(sizes, targets(sizes, weights)))
    rows = checkpoint(_due(_by_source(sizes, rate), seed))
    some = rows.where("rank is not null").select("source", *_ORDER)
    lack = rows.groupBy("s", "target").agg(F.sum(F.col("whole") * F.col("size")).alias("sure")).select("s", (F.col("target") - F.col("sure")).alias("lack"))
    edge = lack.withColumn("low", F.lit(0.0)).withColumn("width", F.lit(1.0)).withColumn("has", F.lit(0).cast("long"))
    for _ in range(2):
        edge = checkpoint(edge)
        bin_ = F.least(F.lit(BINS - 1), F.floor((F.col("rank") - F.col("low")) / F.col("width") * BINS))
        inside = _by_source(some, edge).where("rank >= low and rank < low + width").withColumn("bin", bin_)
        sums = inside.groupBy("s", "low", "width", "has", "lack", "bin").agg(F.sum("size").alias("words"))
        upto = W.partitionBy("s").orderBy("bin")
        sums = sums.withColumn("before", F.col("has") + F.coalesce(F.sum("words").over(upto.rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
        found = sums.where(F.col("before") < F.col("lack")).groupBy("s", "lack").agg(F.max(F.struct("bin", "before", "low", "width")).alias("m"))
        edge = found.select("s", "lack", (F.col("m.low") + F.col("m.bin") * F.col("m.width") / BINS).alias("low"), (F.col("m.width") / BINS).alias("width"), F.col("m.before").alias("has"))
    edge = checkpoint(edge)
    near = _by_source(some, edge).where("rank >= low and rank < low + width")
    near = near.withColumn("before", F.col("has") + F.coalesce(F.sum("size").over(W.partitionBy("s").orderBy(*_ORDER).rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    near = near.where(F.col("before") + F.col("size") <= F.col("lack")).groupBy("s").agg(F.max(F.struct(*_ORDER)).alias("last"), F.max(F.col("before") + F.col("size")).alias("full"))
    gap = F.col("lack") - F.coalesce("full", "has")
    edge = checkpoint(edge.alias("edge").join(near.alias("near"), F.expr("edge.s <=> near.s"), "left").select("edge.s", "low", "last", gap.alias("gap")))
    miss = F.abs(F.col("size") - F.col("gap"))
    fill = _by_source(some, edge).where(~_taken() & (miss < F.col("gap"))).groupBy("s").agg(F.min(F.struct(miss.alias("miss"), *_ORDER)).alias("f"))
    fill = fill.select("s", F.struct(*(F.col(f"f.{c}").alias(c) for c in _ORDER)).alias("fill"))
    edge = edge.alias("edge").join(fill.alias("fill"), F.expr("edge.s <=> fill.s"), "left").select("edge.s", "low", "last", "fill.fill")
    return checkpoint(rate.alias("rate").join(edge.alias("edge"), F.expr("rate.s <=> edge.s"), "left").select("rate.s", "source_size", "target", "rate", "low", "last", "fill"))


def with_copies(rows: DataFrame, planned: DataFrame, seed: str = "mix") -> DataFrame:
    """Adds source_size, target and copies to rows with doc_id, source and size; nothing is shuffled while sources are few."""
    extra = _taken() | F.coalesce(F.struct(*_ORDER) == F.col("fill"), F.lit(False))
    return _due(_by_source(rows, planned), seed).withColumn("copies", (F.col("whole") + F.when(extra, 1).otherwise(0)).cast("long")).select(*rows.columns, "source_size", "target", "copies")


def mix(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), seed: str = "mix") -> DataFrame:
    """Per row: doc_id, source, size, source_size, target and copies to take."""
    sizes = checkpoint(sized(docs))
    return with_copies(sizes, plan(sizes, weights, seed), seed)


def resample(docs: DataFrame, weights: tuple[int, ...] = (1, 2, 3), seed: str = "mix") -> DataFrame:
    """The rows of docs, each as often as the mix takes it."""
    planned = plan(checkpoint(sized(docs)), weights, seed)
    rows = docs.select(F.struct(*docs.columns).alias("doc"), F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), _size("text").alias("size"))
    rows = with_copies(rows, planned, seed).where("copies > 0")
    return rows.select("doc", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).select("doc.*")


def op5_pareto_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(load(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


OP5_SQL = r"""
with recursive sizes as (
  select doc_id, source, cast(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) as bigint) size from documents),
per_source as (
  select source, cast(sum(size) as double) source_size,
    cast([1, 2, 3][cast((row_number() over (order by source asc nulls last) - 1) % 3 + 1 as int)] as double) w
  from sizes group by source),
placed as (
  select *, 3.0::double * source_size cap, row_number() over (order by 3.0::double * source_size / w, source asc nulls last) place from per_source),
levels as (
  select *, (sum(source_size) over () - coalesce(sum(cap) over (order by place rows between unbounded preceding and 1 preceding), 0.0::double))
    / (sum(w) over () - coalesce(sum(w) over (order by place rows between unbounded preceding and 1 preceding), 0.0::double)) level
  from placed),
goal as (
  select source, source_size, least(cap, w * (select arg_min(level, place) from levels where level <= cap / w)) target from levels),
parts as (
  select source,
    cast(sum(case when size < 64 then size else 0 end) as double) s2,
    cast(sum(case when size >= 64 and size < 512 then size else 0 end) as double) s3,
    cast(sum(case when size >= 512 then size else 0 end) as double) s4
  from sizes group by source),
rates as (
  select g.source, source_size, target, s2, s3, s4,
    case when 2*s2+3*s3+4*s4 > 0 then target / (2*s2+3*s3+4*s4) else 0 end r0,
    case when 2*s2+3*s3 > 0 then (target - 3*s4) / (2*s2+3*s3) else 0 end r1,
    case when s2 > 0 then (target - 3*(s3+s4)) / (2*s2) else 0 end r2
  from goal g join parts p on g.source is not distinct from p.source),
rate as (
  select source, source_size, target,
    case when 4*r0 <= 3 then r0 when 3*r1 <= 3 then greatest(r1, 0.75::double) else greatest(r2, 1.0::double) end rate
  from rates),
due as (
  select s.doc_id, s.source, size, source_size, target,
    least(3.0::double, rate * case when size < 64 then 2.0::double when size < 512 then 3.0::double else 4.0::double end) copies
  from sizes s join rate r on s.source is not distinct from r.source),
drawn as (
  select *, floor(copies) whole, copies - floor(copies) p,
    (cast('0x' || substr(md5(coalesce(doc_id::varchar, '') || '|mix'), 1, 13) as bigint) + 0.5::double) / 4503599627370496.0::double u
  from due),
ranked as (
  select *, case when p > 0 and size > 0 then u * (1 - p) / (u * (1 - p) + (1 - u) * p) end rank from drawn),
filled as (
  select *, target - sum(whole * size) over (partition by source) lack,
    case when rank is not null then coalesce(sum(case when rank is not null then size end) over
      (partition by source order by rank nulls last, doc_id, size rows between unbounded preceding and 1 preceding), 0) end before
  from ranked),
edges as (
  select source, max(case when rank is not null and before + size <= lack then row(rank, doc_id, size) end) last,
    any_value(lack) - coalesce(max(case when rank is not null and before + size <= lack then before + size end), 0) gap
  from filled group by source),
fills as (
  select f.source, arg_min(row(rank, doc_id, size), row(abs(size - gap), rank, doc_id, size)) fill
  from filled f join edges e on f.source is not distinct from e.source
  where rank is not null and (last is null or row(rank, doc_id, size) > last) and abs(size - gap) < gap
  group by f.source)
select f.doc_id, f.size, cast(f.source_size as bigint) source_size, f.target,
  cast((whole + case when rank is not null and coalesce(row(rank, f.doc_id, size) <= last, false) then 1
    when rank is not null and coalesce(row(rank, f.doc_id, size) = fill, false) then 1 else 0 end) * size as bigint) taken
from filled f join edges e on f.source is not distinct from e.source
  left join fills g on f.source is not distinct from g.source
"""
