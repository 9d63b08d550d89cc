"""Language identification by rank-order n-gram profiles.

A profile is the most frequent letter n-grams (n = 1..3, words padded with a
blank) in order of frequency. The distance of a document from a language sums,
over the document's profile, how far each n-gram's rank is out of place in the
language's profile; n-grams that the language's profile lacks count as the
largest distance. The nearest language wins; score is 1 less the share of the
largest possible distance.

Language profiles count the n-grams of all training rows: tasks sum them per
language before anything is shuffled, and the frequent ones are ranked in two
steps so that no task gets all n-grams of one language.

The least score of a text in a learned language is learned too: from the low
end of the scores of all labelled rows of like length whose label is found.

Cases: a null text or one without a letter is `und` with score 0, and so is
every text if no row is labelled; ties in frequency are ordered by the n-gram's
code points, ties in distance by the language's name; repeated rows are judged
each on its own; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from nnfactor.llm.durable import crc32_mod, load
from nnfactor.llm.text_arrays import slices

PROFILE, UNKNOWN = 300, "und"
#: Profiles that a task holds at a time; more languages are judged in blocks of about so many, keeping the nearest so far.
BLOCK_LANGUAGES = 500
#: Entries of counts that a task holds before it passes them on.
HOLD = 2_000_000

#: The least score is this part of the score that this share of the labelled rows stays below.
MARGIN, LOW_SHARE = 0.8, 0.01
#: Lengths with fewer labelled rows than this take the least score of all lengths together.
LEAST_ROWS = 100

_POINTS = 0x110000
_BITS = np.uint64(21)


@cache
def letters() -> np.ndarray:
    """For each code point: 0 if it is no letter, else 2 + its lower-case code point."""
    out = np.zeros(_POINTS, np.uint32)
    for c in range(_POINTS):
        ch = chr(c)
        if ch.isalpha():
            low = ch.lower()
            out[c] = 2 + (ord(low) if len(low) == 1 else c)
    return out


class Grams:
    """N-grams (n = 1..3) of all rows of a text column as 64-bit codes.

    A blank is 1 and a letter 2 or more, 21 bits each, so codes of different lengths differ.
    Each word stands between blanks; every letter has one 1-gram, the 2-gram that it ends
    and the 3-gram around it, and a word's last letter also has the 2-gram that it opens.
    """

    def __init__(self, text: pa.Array):
        texts = [x or "" for x in text.to_pylist()]
        joined = "\n".join(["", *texts, ""])
        code = letters()[np.frombuffer(joined.encode("utf-32-le", "replace"), np.uint32)]
        begin = np.zeros(len(texts) + 1, np.int64)
        np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1, out=begin[1:])
        letter = code > 0
        keep = letter.copy()
        keep[:-1] |= letter[1:]
        keep[-1] = True
        stream = np.maximum(code[keep], 1).astype(np.uint64)
        at = np.flatnonzero(stream > 1)
        own, left, right = stream[at], stream[at - 1], stream[at + 1]
        self.parts = [own, (left << _BITS) | own, (((left << _BITS) | own) << _BITS) | right]
        ends = right == 1
        self.final = ((own << _BITS) | np.uint64(1))[ends]
        before = np.zeros(len(code) + 1, np.int64)
        np.cumsum(letter, out=before[1:])
        self.bounds = before[begin + 1]
        count = np.zeros(len(at) + 1, np.int64)
        np.cumsum(ends, out=count[1:])
        self.final_bounds = count[self.bounds]

    def of(self, rows) -> np.ndarray:
        """Codes of the n-grams of some rows, in no order."""
        found = []
        for r in rows:
            a, b = self.bounds[r], self.bounds[r + 1]
            found += [p[a:b] for p in self.parts]
            found.append(self.final[self.final_bounds[r] : self.final_bounds[r + 1]])
        return np.concatenate(found) if found else np.zeros(0, np.uint64)


def runs(codes: np.ndarray, weights: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct codes in order, and how often each occurs (or its weights' sum)."""
    if weights is None:
        codes = np.sort(codes)
    else:
        order = np.argsort(codes, kind="stable")
        codes, weights = codes[order], weights[order]
    if not len(codes):
        return codes, np.zeros(0, np.int64)
    starts = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]]))
    if weights is None:
        return codes[starts], np.diff(np.concatenate([starts, [len(codes)]]))
    return codes[starts], np.add.reduceat(weights, starts)


def learn(docs: DataFrame, size: int = PROFILE) -> DataFrame:
    """lang, code, rank (from 0) of the most frequent n-grams of each language of the rows' text and lang."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[tuple[np.ndarray, np.ndarray]]] = {}
        n = 0

        def merge() -> int:
            for lang, parts in held.items():
                if len(parts) > 1:
                    held[lang] = [runs(np.concatenate([c for c, _ in parts]), np.concatenate([w for _, w in parts]))]
            return sum(len(p[0][0]) for p in held.values())

        def out() -> Iterator[pa.RecordBatch]:
            for lang, [(codes, weights)] in held.items():
                for at in range(0, len(codes), 50_000):
                    part = slice(at, at + 50_000)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(codes[part])), pa.array(codes[part].astype(np.int64)), pa.array(weights[part].astype(np.int64))], names=["lang", "code", "n"])
            held.clear()

        for whole in batches:
            for batch in slices(whole):
                grams = Grams(batch.column(1))
                langs = np.array(batch.column(0).to_pylist(), object)
                for lang in set(langs.tolist()):
                    mine = np.flatnonzero(langs == lang)
                    counted = runs(grams.of(mine))
                    held.setdefault(lang, []).append(counted)
                    n += len(counted[0])
                if n > HOLD and (n := merge()) > HOLD // 2:
                    yield from out()
                    n = 0
        merge()
        yield from out()

    rows = docs.where("lang is not null and text is not null").selectExpr("cast(lang as string) lang", "text")
    counts = rows.mapInArrow(count, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    order = [F.desc("n"), "code"]
    part = W.partitionBy("lang", F.pmod(F.hash("code"), F.lit(64))).orderBy(*order)
    best = counts.withColumn("rank", F.row_number().over(part)).where(F.col("rank") <= size).drop("rank")
    return best.withColumn("rank", F.row_number().over(W.partitionBy("lang").orderBy(*order)) - 1).where(F.col("rank") < size).select("lang", "code", "rank")


class Profiles:
    def __init__(self, rows: list[tuple[str, int, int]], size: int):
        self.size, self.langs = size, sorted({r[0] for r in rows})
        self.codes = np.unique(np.array([r[1] for r in rows], np.uint64))
        self.rank = np.full((len(self.langs), len(self.codes) + 1), -1, np.int32)
        number = {lang: i for i, lang in enumerate(self.langs)}
        at = np.searchsorted(self.codes, np.array([r[1] for r in rows], np.uint64))
        for (lang, _, rank), column in zip(rows, at.tolist(), strict=True):
            self.rank[number[lang], column] = rank

    def judge(self, codes: np.ndarray) -> tuple[str, float]:
        """The nearest language of one text's n-grams, and the score."""
        if not len(codes) or not self.langs:
            return UNKNOWN, 0.0
        own, n = runs(codes)
        own = own[np.argsort(-n, kind="stable")[: self.size]]
        at = np.minimum(np.searchsorted(self.codes, own), len(self.codes) - 1)
        at = np.where(self.codes[at] == own, at, len(self.codes))
        rank = self.rank[:, at]
        distance = np.where(rank < 0, self.size, np.abs(rank - np.arange(len(own)))).sum(axis=1)
        best = int(np.argmin(distance))
        return self.langs[best], float(1 - distance[best] / (self.size * len(own)))


def annotate(docs: DataFrame, profiles: DataFrame, size: int = PROFILE, names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """All columns of docs, and language and score under the given names (which replace columns of that name)."""
    n = profiles.select("lang").distinct().count()
    blocks = max(1, -(-n // BLOCK_LANGUAGES))
    docs = docs.select(*(c for c in docs.columns if c not in names))
    for b in range(blocks):
        part = profiles.where(F.pmod(F.xxhash64("lang"), F.lit(blocks)) == b) if blocks > 1 else profiles
        docs = _judged(docs, Profiles([(r.lang, r.code, r["rank"]) for r in part.collect()], size), names)
    return docs


def _judged(docs: DataFrame, known: Profiles, names: tuple[str, str]) -> DataFrame:
    """docs with the nearest of the known languages, or what an earlier block found if that is nearer (ties by name)."""
    before = names[0] in docs.columns
    schema = docs.schema if before else StructType([*docs.schema.fields, StructField(names[0], StringType()), StructField(names[1], DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                grams = Grams(batch.column(batch.schema.get_field_index("text")))
                got = [known.judge(grams.of([r])) for r in range(batch.num_rows)]
                columns, labels = batch.columns, batch.schema.names
                if before:
                    old = zip(batch.column(labels.index(names[0])).to_pylist(), batch.column(labels.index(names[1])).to_pylist(), strict=True)
                    got = [min(x, y, key=lambda g: (g[0] == UNKNOWN, -g[1], g[0])) for x, y in zip(got, old, strict=True)]
                    columns, labels = columns[:-2], labels[:-2]
                yield pa.RecordBatch.from_arrays([*columns, pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], names=[*labels, *names])

    return docs.mapInArrow(run, schema)


def predict(docs: DataFrame, profiles: DataFrame, size: int = PROFILE) -> DataFrame:
    """doc_id, lang_pred and score of each row."""
    return annotate(docs.selectExpr("cast(doc_id as long) doc_id", "text"), profiles, size).drop("text")


def _length(text: str):
    """The class of length of a text: its characters, in powers of 2."""
    return F.floor(F.log2(F.greatest(F.length(text), F.lit(1)))).cast("int")


def least_score(docs: DataFrame, profiles: DataFrame, size: int = PROFILE):
    """Column of the score under which a row of docs is in no learned language."""
    rows = docs.where("lang is not null and text is not null").selectExpr("cast(lang as string) lang", "text")
    found = annotate(rows, profiles, size).where("lang = lang_pred")
    counts = found.groupBy(_length("text").alias("length"), F.floor(F.col("score") * 1000).cast("int").alias("bin")).count().collect()

    def low(lengths) -> float:
        mine = sorted((r.bin, r["count"]) for r in counts if r.length in lengths)
        n, seen = sum(c for _, c in mine), 0
        for at, c in mine:
            seen += c
            if seen > LOW_SHARE * n:
                return MARGIN * at / 1000
        return 0.0

    lengths = {r.length for r in counts}
    many = sorted(x for x in lengths if sum(r["count"] for r in counts if r.length == x) >= LEAST_ROWS)
    out = F.lit(low(lengths))
    for x in many:
        out = F.when(_length("text") == x, F.lit(low({x}))).otherwise(out)
    return out


def held_out(docs: DataFrame):
    return crc32_mod("doc_id", 4) == 2


def op8_rank_order_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    profiles = learn(docs.where(~held_out(docs)))
    got = predict(docs, profiles)
    return got.select("doc_id", held_out(got).alias("held_out"), "lang_pred", "score")
