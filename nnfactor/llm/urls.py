"""URL filters by association rules, in DataFrame operations only.

Fixed host and path rules judge what they fit. Of all other pages those whose
host has a seed word are labelled block, and rules are mined for the rest: from
the labels of all pages, fixed or not, with the tokens that made a label taken
out of the page's basket, so that what is learned stands beside the reason and
is not the reason itself.

Two thirds of the pages are mined. A token whose pages are blocked often enough
is a rule by itself. For combinations, Spark's FP-growth runs over the baskets
of blocked pages, reduced to tokens that are blocked more often than pages are
on the whole and are no rule yet; of tokens that always occur together one
stands for all, so a template does not bring all its subsets. How often a
combination occurs in all pages is counted through an inverted index, each
combination being filed under its rarest token. Rules need support and
confidence, and the same confidence on the held-out third of the pages. Those
that no shorter one makes needless judge the other pages.

A verdict depends on the set of tokens alone (numbers are replaced by #), so
each distinct set is judged once.

Cases: null url or one without `://`: empty host and path, no rule, no token,
verdict allow; without a page that is labelled block nothing is mined;
ties in rarity go to the smaller token; repeated rows are judged alike; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from nnfactor.llm.durable import checkpoint, load, shared

#: Fixed values: (host, path, verdict) of the base rules.
BASE_RULES = (("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block"))
#: Host words that label a page block where no base rule fits.
SEEDS = ("ads", "adult", "bets", "betting", "casino", "gambling", "malware", "phishing", "pills", "porn", "spam", "tracker", "viagra", "xxx")

#: A rule needs this share of the blocked pages that are mined, and this many.
MIN_SUPPORT, MIN_COUNT = 0.01, 5
MIN_CONFIDENCE = 0.8
#: One page in so many is held out of mining, for testing rules.
HELD_OUT = 3

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def parts(pages: DataFrame) -> DataFrame:
    """Adds host, path and query text to page_id and url."""
    rest = "case when instr(url, '://') > 0 then substring(url, instr(url, '://') + 3) else '' end"
    out = pages.selectExpr("cast(page_id as long) page_id", "url", f"{rest} rest").withColumn("raw", F.expr("regexp_extract(rest, '^[^/?#]*', 0)"))
    out = out.withColumn("after", F.expr("substring(rest, length(raw) + 1)"))
    return out.select("page_id", "url", F.translate("raw", _UPPER, _LOWER).alias("host"), F.expr("regexp_extract(after, '^[^?#]*', 0)").alias("path"), F.expr(r"regexp_extract(after, '^[^?#]*[?]([^#]*)', 1)").alias("query"))


def fixed_rule(rules=BASE_RULES) -> Column:
    """The longest fixed rule that fits, as struct(rule, verdict); null if none does."""
    out = None
    for host, path, verdict in sorted(rules, key=lambda r: -len(r[0] + r[1])):
        fits = ((F.col("host") == host) | F.col("host").endswith(f".{host}")) & F.col("path").startswith(path)
        value = F.struct(F.lit(host + path).alias("rule"), F.lit(verdict).alias("verdict"))
        out = F.when(fits, value) if out is None else out.when(fits, value)
    return out


def tokens() -> Column:
    """Distinct tokens of a row of parts(): host words, top-level domain, path segments, query keys."""
    return F.expr(
        """array_sort(array_distinct(concat(
          transform(filter(split(host, '[.-]'), x -> x <> ''), x -> concat('w:', x)),
          case when host <> '' then array(concat('t:', regexp_extract(host, '[^.]*$', 0))) else array() end,
          transform(filter(split(path, '/'), x -> x <> ''), x -> concat('p:', regexp_replace(x, '[0-9]+', '#'))),
          transform(filter(split(query, '&'), x -> x <> ''), x -> concat('q:', regexp_extract(x, '^[^=]*', 0))))))"""
    )


def held_out(page_id: str = "page_id") -> Column:
    return F.conv(F.substring(F.md5(F.coalesce(F.col(page_id).cast("string"), F.lit("")).cast("binary")), 1, 8), 16, 10).cast("long") % HELD_OUT == 0


def _counts() -> list[Column]:
    """Pages mined and blocked ones among them, and the same of held-out pages."""
    of = lambda x: F.count(F.when(F.expr(x), 1))
    return [of("not held").alias("total"), of("not held and blocked").alias("hit"), of("held").alias("held_total"), of("held and blocked").alias("held_hit")]


_GOOD = f"hit >= {MIN_CONFIDENCE} * total and held_hit >= {MIN_CONFIDENCE} * held_total"


def containing(sets: DataFrame, combos: DataFrame) -> DataFrame:
    """Pairs of a row of sets (with tokens) and one of combos (key and antecedent) whose tokens it has all."""
    met = sets.withColumn("key", F.explode("tokens")).join(shared(combos), "key")
    return met.where("size(array_except(antecedent, tokens)) = 0")


def mine(labelled: DataFrame) -> DataFrame:
    """antecedent and its key (rarest token) of the rules that point to block, from tokens (a page's basket), blocked and held."""
    spark = labelled.sparkSession
    empty = spark.createDataFrame([], "key string, antecedent array<string>")
    labelled = checkpoint(labelled)
    whole = labelled.agg(*_counts()).first()
    if not whole.hit:
        return empty
    least = max(MIN_COUNT, -(-int(whole.hit) * MIN_SUPPORT // 1))
    # the fingerprint tells tokens that always occur together
    print_ = F.struct(F.sum(F.xxhash64("tokens") % (1 << 31)), F.expr("bit_xor(xxhash64(tokens, 7))")).alias("print")
    tokens_ = checkpoint(labelled.select("blocked", "held", "tokens", F.explode("tokens").alias("token")).groupBy("token").agg(*_counts(), print_).where(F.col("hit") >= least))
    single = tokens_.where(_GOOD).select(F.col("token").alias("key"), F.array("token").alias("antecedent"))
    rare = tokens_.where(F.col("hit") * whole.total > F.col("total") * whole.hit).join(single.select(F.col("key").alias("token")), "token", "left_anti")
    rare = rare.groupBy("print", "total", "hit").agg(F.min("token").alias("token"))
    known = checkpoint(rare.select("token", F.col("total").alias("freq")))
    baskets = labelled.where("blocked and not held").withColumn("page", F.monotonically_increasing_id()).select("page", F.explode("tokens").alias("token"))
    baskets = checkpoint(baskets.join(shared(known.select("token")), "token").groupBy("page").agg(F.collect_list("token").alias("items")).where("size(items) > 1"))
    n = baskets.count()
    if n < least:
        return checkpoint(single)
    combos = FPGrowth(itemsCol="items", minSupport=(least - 0.5) / n, minConfidence=1.0).fit(baskets).freqItemsets
    combos = combos.where("size(items) > 1").select(F.array_sort("items").alias("antecedent"))
    key = combos.select("antecedent", F.explode("antecedent").alias("token")).join(known, "token").groupBy("antecedent").agg(F.min_by("token", F.struct("freq", "token")).alias("key"))
    kinds = labelled.groupBy("tokens").agg(*_counts())
    met = containing(kinds, checkpoint(key)).groupBy("key", "antecedent").agg(*(F.sum(c).alias(c) for c in ("total", "hit", "held_total", "held_hit")))
    rules = checkpoint(met.where(F.col("hit") >= least).where(_GOOD).select("key", "antecedent"))
    # a rule falls where one with fewer of its tokens holds
    short = rules.select(F.col("antecedent").alias("less"), F.col("antecedent")[0].alias("token"))
    needless = rules.select("antecedent", F.explode("antecedent").alias("token")).join(short, "token").where("size(less) < size(antecedent) and size(array_except(less, antecedent)) = 0").select("antecedent").distinct()
    return checkpoint(single.unionByName(rules.join(needless, "antecedent", "left_anti")))


def judge(pages: DataFrame) -> DataFrame:
    """Per row: page_id, host, path, rule (fixed, or null), verdict and by (rule, seed, mined or default)."""
    rows = parts(pages).withColumn("fixed", fixed_rule()).withColumn("tokens", tokens())
    seeds = F.array(*(F.lit(f"w:{s}") for s in SEEDS))
    rows = checkpoint(rows.withColumn("seed", F.col("fixed").isNull() & F.arrays_overlap("tokens", seeds)).select("page_id", "host", "path", "fixed", "seed", "tokens"))
    # fixed rules are made of top-level domains and paths, so these are no evidence beside them
    basket = F.when(F.col("fixed").isNull(), F.array_except("tokens", seeds)).otherwise(F.filter(F.array_except("tokens", seeds), lambda x: x.startswith("w:") | x.startswith("q:")))
    blocked = F.coalesce(F.col("fixed.verdict") == "block", F.col("seed"))
    rules = mine(rows.select(basket.alias("tokens"), blocked.alias("blocked"), held_out().alias("held")))
    free = rows.where("fixed is null and not seed")
    met = checkpoint(containing(free.select("tokens").distinct(), rules).select("tokens").distinct().withColumn("mined", F.lit(True)))
    free = free.join(shared(met), "tokens", "left")
    verdict, by = F.when(F.col("mined"), "block").otherwise("allow"), F.when(F.col("mined"), "mined").otherwise("default")
    rule = F.lit(None).cast("string").alias("rule")
    return (
        rows.where("fixed is not null")
        .select("page_id", "host", "path", F.col("fixed.rule").alias("rule"), F.col("fixed.verdict").alias("verdict"), F.lit("rule").alias("by"))
        .unionByName(rows.where("seed").select("page_id", "host", "path", rule, F.lit("block").alias("verdict"), F.lit("seed").alias("by")))
        .unionByName(free.select("page_id", "host", "path", rule, verdict.alias("verdict"), by.alias("by")))
    )


def op10_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(load(spark, sf_dir, "pages"))


_SEED_SQL = ", ".join(f"'w:{s}'" for s in SEEDS)
_FITS = "(host = '{0}' or ends_with(host, '.{0}')) and starts_with(path, '{1}')"
_ORDERED = sorted(BASE_RULES, key=lambda r: -len(r[0] + r[1]))
_RULE_SQL = "case " + " ".join(f"when {_FITS.format(h, p)} then '{h}{p}'" for h, p, _ in _ORDERED) + " end"
_VERDICT_SQL = "case " + " ".join(f"when {_FITS.format(h, p)} then '{v}'" for h, p, v in _ORDERED) + " end"

OP10_SQL = rf"""
with split as (
  select page_id, case when contains(url, '://') then substr(url, instr(url, '://') + 3) else '' end rest from pages),
parts as (
  select page_id, translate(regexp_extract(rest, '^[^/?#]*'), '{_UPPER}', '{_LOWER}') host,
    regexp_extract(substr(rest, length(regexp_extract(rest, '^[^/?#]*')) + 1), '^[^?#]*') path,
    regexp_extract(substr(rest, length(regexp_extract(rest, '^[^/?#]*')) + 1), '^[^?#]*[?]([^#]*)', 1) query
  from split),
rows_ as (
  select page_id, host, path, {_RULE_SQL} rule, {_VERDICT_SQL} fixed,
    list_sort(list_distinct(list_concat(
      list_transform(list_filter(regexp_split_to_array(host, '[.-]'), lambda x: x <> ''), lambda x: 'w:' || x),
      case when host <> '' then ['t:' || regexp_extract(host, '[^.]*$')] else [] end,
      list_transform(list_filter(string_split(path, '/'), lambda x: x <> ''), lambda x: 'p:' || regexp_replace(x, '[0-9]+', '#', 'g')),
      list_transform(list_filter(string_split(query, '&'), lambda x: x <> ''), lambda x: 'q:' || regexp_extract(x, '^[^=]*'))))) tokens
  from parts),
labelled as (
  select *, fixed is null and list_has_any(tokens, [{_SEED_SQL}]) seed,
    cast('0x' || substr(md5(coalesce(page_id::varchar, '')), 1, 8) as bigint) % {HELD_OUT} = 0 held
  from rows_),
baskets as (
  select row_number() over () id, coalesce(fixed = 'block', seed) blocked, held,
    list_filter(tokens, lambda x: not list_contains([{_SEED_SQL}], x) and (fixed is null or starts_with(x, 'w:') or starts_with(x, 'q:'))) tokens
  from labelled),
n as (select count(*) filter (not held) total_n, count(*) filter (not held and blocked) hit_n from baskets),
least as (select total_n, hit_n, greatest({MIN_COUNT}, ceil({MIN_SUPPORT} * hit_n)) least from n),
one as (select id, blocked, held, unnest(tokens) a from baskets),
tokens_ as (
  select a, count(*) filter (not held) total, count(*) filter (not held and blocked) hit, count(*) filter (held) held_total, count(*) filter (held and blocked) held_hit
  from one group by a having count(*) filter (not held and blocked) >= (select least from least)),
single as (select a from tokens_ where {_GOOD}),
rare as (select a from tokens_, least where hit * total_n > total * hit_n and a not in (select a from single)),
beside as (select * from one where a in (select a from rare)),
pairs as (
  select x.a a, y.a b, count(*) filter (not x.held) total, count(*) filter (not x.held and x.blocked) hit, count(*) filter (x.held) held_total, count(*) filter (x.held and x.blocked) held_hit
  from beside x join beside y on x.id = y.id and x.a < y.a group by x.a, y.a),
rules as (
  select [a] antecedent from single
  union all
  select [a, b] from pairs where hit >= (select least from least) and {_GOOD}),
kinds as (select distinct tokens from labelled where fixed is null and not seed),
met as (select distinct tokens from kinds, rules where list_has_all(tokens, antecedent))
select page_id, host, path, rule, coalesce(fixed, case when seed or m.tokens is not null then 'block' else 'allow' end) verdict,
  case when fixed is not null then 'rule' when seed then 'seed' when m.tokens is not null then 'mined' else 'default' end "by"
from labelled r left join met m on r.tokens = m.tokens and r.fixed is null and not r.seed
"""
