"""Quality rules with risk-controlled thresholds.

Each rule is a score of a document in [0, 1], high for junk. The labelled texts,
each counted once however often it repeats, are dealt into two halves by hash.
On one half every rule gets its cutoff within a stratum (language): the one with
the best net gain, rejected bad texts less `price` for each good one. The rules
of a stratum are then put in order of their gain.

The other half is the holdout. The hypothesis on test is that a stratum's first
so many rules together reject more than `max_false` of its good documents; the
exact binomial tail of the good ones that any of them rejects is its p-value.
Rules are added as long as that is refuted (a fixed sequence), and the error
`delta` is shared by all strata (Bonferroni). So with probability 1 - delta the
rules in use, taken together, reject no more than `max_false` of the good
documents of any stratum.

Cases: null or empty text has no words and fails the base rule; a null language
is a stratum of its own; several labels of one document count as their worst;
a text counts once however many labelled rows have it, as its worst; labels
without a document are ignored; without enough labels only the base rule
rejects; ties in gain go to the rule that stands first; repeated rows are judged each on its own; an empty table gives no
rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.llm.durable import MOST_BROADCAST, checkpoint, load, shared
from nnfactor.llm.text_arrays import SPACE, mix, slices, spread, sums, text_buffer, word_hashes, word_spans

WINDOW, MIN_WORDS, MAX_REPEAT_PERCENT = 8, 20, 30
#: Rules; each is a score of that name from measure().
RULES = ("symbols", "capitals", "dup_lines", "repeats", "stutter")
#: Cutoffs are multiples of 1 / GRID.
GRID = 200
MAX_FALSE, DELTA, PRICE = 0.02, 0.1, 20
#: Part of max_false that one rule may use where its cutoff is chosen, so that several pass the holdout together.
RULE_SHARE = 0.25
#: A rule has to reject so many bad documents, and one more for each STEP bins that its cutoff is lowered,
#: so that single ones do not draw it towards the good.
LEAST_GAIN, STEP = 3, 20

_SYMBOL, _UPPER, _LETTER = np.zeros(256, bool), np.zeros(256, bool), np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True
_UPPER[65:91] = _LETTER[65:91] = _LETTER[97:123] = True
_BLANKS = b" \t\n\x0b\x0c\r"
_MIXERS = mix(np.arange(1, WINDOW + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
SCHEMA = "doc_id long, stratum string, digest long, " + ", ".join(f"{c} long" for c in COUNTS) + ", " + ", ".join(f"s_{r} double" for r in RULES)


def repeated_words(hashes: np.ndarray, rows: np.ndarray, before: np.ndarray) -> np.ndarray:
    """Per row, the words that lie in a window of 8 words found twice or more in that row.

    Windows are compared by 64-bit hashes.
    """
    n_rows, n = len(before) - 1, len(hashes)
    if n < WINDOW:
        return np.zeros(n_rows, np.int64)
    m = n - WINDOW + 1
    key = np.zeros(m, np.uint64)
    for j, factor in enumerate(_MIXERS):
        key += hashes[j : j + m] * factor
    key = mix(mix(key) + rows[:m].astype(np.uint64))
    whole = np.flatnonzero(rows[:m] == rows[WINDOW - 1 :])
    key = key[whole]
    ordered = np.sort(key)
    twice = ordered[1:][ordered[1:] == ordered[:-1]]
    if not len(twice):
        return np.zeros(n_rows, np.int64)
    twice = np.unique(twice)
    at = np.minimum(np.searchsorted(twice, key), len(twice) - 1)
    here = whole[twice[at] == key]
    edge = np.zeros(n + 1, np.int32)
    edge[here] += 1
    np.subtract.at(edge, here + WINDOW, 1)
    return sums(np.cumsum(edge[:-1]) > 0, before)


def repeated_lines(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per row: lines with a word, and those of them that equal an earlier one."""
    data, some = buf.tobytes(), sums(buf == 10, offsets)
    lines, equal = np.zeros(len(some), np.int64), np.zeros(len(some), np.int64)
    for r in range(len(some)):
        text = data[offsets[r] : offsets[r + 1]]
        if not some[r]:
            lines[r] = bool(text.strip(_BLANKS))
            continue
        own = [x for x in text.split(b"\n") if x.strip(_BLANKS)]
        lines[r], equal[r] = len(own), len(own) - len(set(own))
    return lines, equal


def measure_arrays(text: pa.Array) -> dict[str, np.ndarray]:
    """Counts and scores of each text of a column."""
    buf, offsets = text_buffer(text)
    starts, ends, before = word_spans(buf, offsets, SPACE)
    hashes, n_words = word_hashes(buf, starts, ends), np.diff(before)
    rows = spread(n_words)
    lines, n_dup_lines = repeated_lines(buf, offsets)
    n_repeat = repeated_words(hashes, rows, before)
    same = np.zeros(len(hashes), bool)
    same[1:] = (hashes[1:] == hashes[:-1]) & (rows[1:] == rows[:-1])
    out = {
        "n_words": n_words,
        "word_chars": sums(~SPACE[buf] & ((buf & 0xC0) != 0x80), offsets),
        "n_symbols": sums(_SYMBOL[buf], offsets),
        "n_dup_lines": n_dup_lines,
        "n_repeat_words": n_repeat,
    }
    per = lambda x, y: np.minimum(1.0, x / np.maximum(1, y))
    return out | {
        "s_symbols": per(out["n_symbols"], n_words),
        "s_capitals": per(sums(_UPPER[buf], offsets), sums(_LETTER[buf], offsets)),
        "s_dup_lines": per(n_dup_lines, lines),
        "s_repeats": per(n_repeat, n_words),
        "s_stutter": per(sums(same, before), n_words),
    }


def measure(docs: DataFrame, stratum: str = "lang") -> DataFrame:
    """doc_id, stratum, digest of the text, the counts and the score s_<rule> of every rule, for each row."""
    names = ["doc_id", "stratum", "digest", *COUNTS, *(f"s_{r}" for r in RULES)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                got = measure_arrays(batch.column(3))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), *(pa.array(got[n]) for n in names[3:])], names=names)

    return docs.selectExpr("cast(doc_id as long) doc_id", f"cast({stratum} as string) stratum", "xxhash64(text) digest", "text").mapInArrow(run, SCHEMA)


def binomial_tail(x: int, n: int, p: float) -> float:
    """P(at most x of n), each with probability p."""
    if x >= n:
        return 1.0
    log = lambda k: math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) + k * math.log(p) + (n - k) * math.log1p(-p)
    return min(1.0, math.fsum(math.exp(log(k)) for k in range(x + 1)))


def cutoff(good: np.ndarray, bad: np.ndarray, most_false: float, price: float) -> tuple[int, float] | None:
    """The bin from which a rule rejects and its net gain, given good and bad texts by bin; None: the rule is off."""
    n, x, y, best, gain = int(good.sum()), 0, 0, None, 0.0
    for at in range(len(good) - 1, 0, -1):  # a score of 0 is never a ground for rejection
        x, y = x + int(good[at]), y + int(bad[at])
        if n == 0 or x > most_false * n:
            break
        far = 0 if best is None else (best - at) / STEP
        if y - price * x > gain and y - price * x >= gain + far:
            best, gain = at, y - price * x
    return (best, gain) if gain >= LEAST_GAIN else None


def certified(rejected: list[int], n: int, max_false: float, error: float) -> int:
    """How many rules may be used, given how many of n good holdout texts the first, the first two, .. reject."""
    for i, x in enumerate(rejected):
        if n == 0 or binomial_tail(x, n, max_false) > error:
            return i
    return len(rejected)


def labelled(measured: DataFrame, labels: DataFrame) -> DataFrame:
    """Labelled texts that the base rule keeps, each once in a stratum: its scores, whether it is good, and whether it is in the holdout."""
    label = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("good"))
    rows = measured.where(f"n_words >= {MIN_WORDS} and 100 * n_repeat_words <= {MAX_REPEAT_PERCENT} * n_words").join(shared(label), "doc_id")
    scores = [F.first(f"s_{r}").alias(f"s_{r}") for r in RULES]
    return rows.groupBy("stratum", "digest").agg((F.min("good") > 0).alias("good"), *scores).withColumn("held", F.col("digest") % 2 == 0)


def thresholds(measured: DataFrame, labels: DataFrame, max_false: float = MAX_FALSE, delta: float = DELTA, price: float = PRICE) -> DataFrame:
    """stratum, rule, cutoff (score from which the rule rejects) of the rules in use."""
    texts = checkpoint(labelled(measured, labels))
    each = F.explode(F.array(*(F.struct(F.lit(r).alias("rule"), F.col(f"s_{r}").alias("score")) for r in RULES)))
    rows = texts.select("stratum", "digest", "good", "held", each.alias("s")).select("*", "s.rule", "s.score")
    bin_ = F.least(F.lit(GRID), F.floor(F.col("score") * GRID)).cast("int").alias("bin")
    counts = rows.where("not held").groupBy("stratum", "rule", bin_).agg(F.sum(F.col("good").cast("long")).alias("good"), F.sum((~F.col("good")).cast("long")).alias("bad"))

    def choose(pdf: pd.DataFrame) -> pd.DataFrame:
        found = []
        for rule in RULES:
            mine = pdf[pdf.rule == rule]
            good, bad = np.zeros(GRID + 1, np.int64), np.zeros(GRID + 1, np.int64)
            good[mine.bin], bad[mine.bin] = mine.good, mine.bad
            if (got := cutoff(good, bad, RULE_SHARE * max_false, price)) is not None:
                found.append((pdf.stratum.iloc[0], rule, got[0] / GRID, got[1]))
        found.sort(key=lambda r: -r[3])
        return pd.DataFrame([(*r[:3], i + 1) for i, r in enumerate(found)], columns=["stratum", "rule", "cutoff", "place"])

    chosen = checkpoint(counts.groupBy("stratum").applyInPandas(choose, "stratum string, rule string, cutoff double, place int"))
    good = texts.where("held and good").groupBy("stratum").agg(F.count("*").alias("n"))
    sizes = checkpoint(good.join(chosen.select(F.col("stratum").alias("s"), "place"), F.expr("stratum <=> s")).groupBy("stratum", "n").agg(F.max("place").alias("places")))
    # a stratum can only be certified with so many good texts, which bounds the number of hypotheses
    least = math.ceil(math.log(delta) / math.log1p(-max_false))
    sizes = sizes.where(F.col("n") >= least)
    n_tests = max(1, sizes.count())
    hit = rows.where("held and good").alias("r").join(shared(chosen).alias("c"), F.expr("r.stratum <=> c.stratum and r.rule = c.rule and r.score >= c.cutoff"))
    first = hit.groupBy("r.stratum", "r.digest").agg(F.min("c.place").alias("place")).groupBy("stratum", "place").agg(F.count("*").alias("x"))
    sums = sizes.alias("z").join(first.alias("f"), F.expr("z.stratum <=> f.stratum"), "left").select("z.stratum", "n", "places", F.coalesce("f.place", F.lit(1)).alias("place"), F.coalesce("x", F.lit(0)).alias("x"))

    def test(pdf: pd.DataFrame) -> pd.DataFrame:
        x = np.zeros(int(pdf.places.iloc[0]) + 1, np.int64)
        x[pdf.place] = pdf.x
        used = certified(np.cumsum(x[1:]).tolist(), int(pdf.n.iloc[0]), max_false, delta / n_tests)
        return pd.DataFrame({"stratum": [pdf.stratum.iloc[0]], "used": [used]})

    used = sums.groupBy("stratum").applyInPandas(test, "stratum string, used int")
    return chosen.alias("c").join(used.alias("u"), F.expr("c.stratum <=> u.stratum and c.place <= u.used")).select("c.stratum", "rule", "cutoff")


def limits(found: DataFrame) -> DataFrame:
    """One row for each stratum with rules: _stratum, and _limit_<rule> or null."""
    wide = found.groupBy(F.col("stratum").alias("_stratum")).agg(*(F.min(F.when(F.col("rule") == r, F.col("cutoff"))).alias(f"_limit_{r}") for r in RULES))
    return shared(checkpoint(wide))


def judge(docs: DataFrame, labels: DataFrame, stratum: str = "lang", **risk) -> DataFrame:
    """Per row: doc_id, the counts, base_failed, kept and failed_rules (array of rule names)."""
    measured = checkpoint(measure(docs, stratum))
    found = measured.join(limits(thresholds(measured, labels, **risk)), F.expr("stratum <=> _stratum"), "left")
    base = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    failed = F.array_compact(F.array(*(F.when(F.col(f"s_{r}") >= F.col(f"_limit_{r}"), F.lit(r)) for r in RULES)))
    return found.select("doc_id", *COUNTS, base.alias("base_failed"), (~base & (F.size(failed) == 0)).alias("kept"), failed.alias("failed_rules"))


def keep(docs: DataFrame, labels: DataFrame, stratum: str = "lang", **risk) -> DataFrame:
    """The rows of docs that judge() keeps, all columns; only labelled texts are measured twice, and none is shuffled while strata are few."""
    ids = labels.where("quality is not null and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    few = ids.count() <= MOST_BROADCAST
    some = docs.join(F.broadcast(ids), "doc_id", "left_semi") if few else docs
    columns = docs.columns
    rows = docs.join(limits(thresholds(measure(some, stratum), labels, **risk)), F.expr(f"cast(`{stratum}` as string) <=> _stratum"), "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                got = measure_arrays(batch.column(columns.index("text")))
                ok = (got["n_words"] >= MIN_WORDS) & (100 * got["n_repeat_words"] <= MAX_REPEAT_PERCENT * got["n_words"])
                for i, rule in enumerate(RULES):
                    ok &= got[f"s_{rule}"] < batch.column(len(columns) + i).fill_null(math.inf).to_numpy()
                yield batch.select(list(range(len(columns)))).filter(pa.array(ok))

    return rows.select(*(docs[c] for c in columns), *(f"_limit_{r}" for r in RULES)).mapInArrow(run, docs.schema)


def op4_risk_controlled_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))
