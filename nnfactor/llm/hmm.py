"""Hidden Markov language model over words, and an add-one unigram beside it.

States emit symbols: each of the most frequent training words is a symbol, and
every other word belongs to one of 54 shape classes (its last letter, and
whether it has bytes beyond ASCII), which are symbols too. Within a class a
word has its add-one share of the class's training count, with one slot for all
unseen words, so the model gives every text a probability.

Training counts cover all training rows. The model starts from a bounded sample
of segments (SAMPLE, chosen by hash) on which Baum-Welch runs on the driver;
then rounds of Baum-Welch run over all training rows, whose expected counts are
summed per task and then over tasks, until a round raises the training
likelihood by less than TOLERANCE a token (or MOST_ROUNDS are done). Long texts
are worked on in segments side by side; each is run with CONTEXT tokens before
and after it, so that the state is carried over its bounds, and counts its own
tokens alone. A text's likelihood comes from the scaled forward recursion over
its whole sequence.

Word counts stay distributed. Words counted often enough that at most LOCAL of
them exist are looked up in the tasks by hash; all others are joined with the
counts by word.

Cases: null text is empty: one token, the end; a null id counts as empty text
for the split; with no training row every probability is that of the empty
model (base 0); ties in counts fall on one side of a count threshold together;
repeated rows are scored each on its own; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.llm.durable import checkpoint, crc32_mod, join_hot, load
from nnfactor.llm.text_arrays import LOWER, SPACE, hash_of, mix, slices, spread, text_buffer, word_hashes, word_spans

STATES, SYMBOLS, LOCAL, CLASSES = 8, 8192, 1 << 18, 54
SEGMENT, CONTEXT, SAMPLE, SAMPLE_ROUNDS = 256, 32, 6_000, 12
#: Gain of the log likelihood (natural, a token) below which training stops, and the most rounds over all rows.
TOLERANCE, MOST_ROUNDS = 0.01, 8
#: Distinct words that a task holds before it passes their counts on.
HOLD = 400_000
#: Tokens whose forward recursion runs side by side.
TOKENS = 1_500_000
END = ""


def shapes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Shape class of each word: last letter (of the last two bytes) or none, and whether a byte is beyond ASCII."""
    last = buf[ends - 1] if len(ends) else buf[:0]
    prior = buf[np.maximum(ends - 2, starts)] if len(ends) else buf[:0]
    is_letter = lambda x: (x >= 97) & (x <= 122)
    pick = np.where(is_letter(last), last, prior)
    letter = np.where(is_letter(pick), pick - 96, 0).astype(np.int64)
    beyond = np.zeros(len(buf) + 1, np.int64)
    np.cumsum(buf >= 128, out=beyond[1:])
    return letter + 27 * (beyond[ends] > beyond[starts])


def count_words(docs: DataFrame) -> DataFrame:
    """word, h (its hash), shape and c (number of occurrences) over all rows; the end of each text counts as the word ''."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[bytes, list] = {}
        n_texts = 0

        def out() -> Iterator[pa.RecordBatch]:
            items = iter(held.items())
            while part := list(itertools.islice(items, 50_000)):
                columns = [pa.array([k for k, _ in part], pa.binary()).cast(pa.string())]
                columns += [pa.array([v[i] for _, v in part], pa.int64()) for i in range(3)]
                yield pa.RecordBatch.from_arrays(columns, names=["word", "h", "shape", "c"])
            held.clear()

        for whole in batches:
            n_texts += whole.num_rows
            for batch in slices(whole):
                buf, offsets = text_buffer(batch.column(0))
                buf = LOWER[buf]
                starts, ends, _ = word_spans(buf, offsets, SPACE)
                h, first, n = np.unique(word_hashes(buf, starts, ends), return_index=True, return_counts=True)
                data, shape = buf.tobytes(), shapes(buf, starts[first], ends[first])
                for a, b, x, s, c in zip(starts[first].tolist(), ends[first].tolist(), h.astype(np.int64).tolist(), shape.tolist(), n.tolist(), strict=True):
                    word = data[a:b]
                    if (entry := held.get(word)) is None:
                        held[word] = [x, s, c]
                    else:
                        entry[2] += c
                if len(held) > HOLD:
                    yield from out()
        if n_texts:
            held[b""] = [int(hash_of(b"").astype(np.int64)), 0, n_texts]
        yield from out()

    counts = docs.select("text").mapInArrow(run, "word string, h long, shape long, c long")
    return counts.groupBy("word", "h", "shape").agg(F.sum("c").alias("c"))


class HashIndex:
    """Positions of 64-bit keys in a sorted array, -1 for others, by a table of slots with a search for what shares one."""

    def __init__(self, keys: np.ndarray, bits: int = 21):
        self.keys, self.shift = np.concatenate([keys, keys[-1:]]) if len(keys) else np.zeros(1, np.uint64), np.uint64(64 - bits)
        self.none = not len(keys)
        self.slot = np.full(1 << bits, -1, np.int32)
        self.crowded = np.zeros(1 << bits, bool)
        where = (keys >> self.shift).astype(np.int64)
        self.slot[where] = np.arange(len(keys))
        self.crowded[where[:-1][where[1:] == where[:-1]]] = True

    def find(self, h: np.ndarray) -> np.ndarray:
        if self.none:
            return np.full(len(h), -1, np.int64)
        where = (h >> self.shift).astype(np.int64)
        at = self.slot[where].astype(np.int64)
        at[self.keys[at] != h] = -1
        more = np.flatnonzero((at < 0) & self.crowded[where])
        if len(more):
            found = np.searchsorted(self.keys[:-1], h[more])
            found = np.minimum(found, len(self.keys) - 2)
            at[more] = np.where(self.keys[found] == h[more], found, -1)
        return at


@dataclass
class Lexicon:
    """Totals of the training tokens, and the words that tasks look up by themselves."""

    total: int
    distinct: int
    keys: np.ndarray  # sorted hashes of local words
    counts: np.ndarray
    symbol: np.ndarray  # of each local word; its own, or that of its class
    n_words: int  # symbols that are words; classes follow
    class_total: np.ndarray  # training tokens of each class plus its distinct words plus one
    unigram: np.ndarray  # add-one share of each symbol

    @property
    def base_log(self) -> float:
        return float(np.log10(self.total + self.distinct + 1))


def lexicon(counts: DataFrame, symbols: int = SYMBOLS, local: int = LOCAL) -> Lexicon:
    """What the driver holds of the counts: no more than `local` words, and sums by class."""
    sizes = counts.groupBy("c").agg(F.count("*").alias("n")).orderBy(F.desc("c")).limit(local).toArrow().to_pandas()
    reach = sizes.n.cumsum()
    floor = lambda most: int(sizes.c[reach <= most].min()) if len(sizes) and reach.iloc[0] <= most else 1 << 62
    word_floor, local_floor = floor(symbols), floor(local)
    near = counts.where((F.col("c") >= local_floor) | (F.col("word") == END)).select("h", "shape", "c").toArrow().to_pandas()
    by_class = counts.groupBy("shape").agg(F.sum("c").alias("c"), F.count("*").alias("v"), F.sum(F.when(F.col("c") >= word_floor, F.col("c")).otherwise(0)).alias("wc"), F.sum((F.col("c") >= word_floor).cast("long")).alias("wv")).toArrow().to_pandas()
    h = near.h.to_numpy(np.int64).astype(np.uint64)
    order = np.argsort(h)
    h, c, shape = h[order], near.c.to_numpy(np.int64)[order], near["shape"].to_numpy(np.int64)[order]
    is_word = c >= word_floor
    n_words = int(is_word.sum())
    symbol = np.where(is_word, np.cumsum(is_word) - 1, n_words + shape)
    class_c, class_v = np.zeros(CLASSES), np.zeros(CLASSES)
    at = by_class["shape"].to_numpy(np.int64)
    class_c[at], class_v[at] = by_class.c - by_class.wc, by_class.v - by_class.wv
    unigram = np.concatenate([c[is_word], class_c]) + 1.0
    return Lexicon(int(by_class.c.sum()), int(by_class.v.sum()), h, c, symbol, n_words, class_c + class_v + 1, unigram / unigram.sum())


def encode(docs: DataFrame, lex: Lexicon) -> DataFrame:
    """Per row: symbols (binary, 16 bits each), local sums, and the words that have to be joined with the counts."""
    names = ["doc_id", "train", "n_tokens", "n_known", "logs", "tail_logs", "symbols", "far"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index, log_c = HashIndex(lex.keys), np.log10(np.concatenate([lex.counts, [0]]) + 1.0)
        log_z = np.concatenate([np.zeros(lex.n_words), np.log10(lex.class_total)])
        symbol_of = np.concatenate([lex.symbol, [0]])
        [end] = index.find(np.array([hash_of(b"")]))
        end_symbol = int(lex.symbol[end]) if end >= 0 else lex.n_words
        for whole in batches:
            for batch in slices(whole):
                buf, offsets = text_buffer(batch.column(2))
                buf = LOWER[buf]
                starts, ends, before = word_spans(buf, offsets, SPACE)
                n = np.diff(before)
                rows = spread(n)
                hashes = word_hashes(buf, starts, ends)
                at = index.find(hashes)
                far = at < 0
                symbol = symbol_of[at]
                away = np.flatnonzero(far)
                symbol[away] = lex.n_words + shapes(buf, starts[away], ends[away])
                tail = symbol >= lex.n_words
                logs = log_c[at]
                add = lambda x: np.bincount(rows, x, minlength=len(n))
                end_log, end_tail = float(log_c[end]), end_symbol >= lex.n_words
                sums = add(logs) + end_log
                tails = add(np.where(tail, logs - log_z[symbol], 0.0)) + (end_log - log_z[end_symbol] if end_tail else 0.0)
                known = n - np.bincount(rows[away], minlength=len(n)) + int(end >= 0)
                stream = np.insert(symbol.astype("<i2"), before[1:], end_symbol)
                bounds = 2 * (before + np.arange(len(before)))
                data = stream.tobytes()
                seqs = pa.array([data[a:b] for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)], pa.binary())
                text = buf.tobytes()
                # each far word once a text, with how often it stands there
                order = np.lexsort((hashes[away], rows[away]))
                h, r = hashes[away][order], rows[away][order]
                head = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (r[1:] != r[:-1])])) if len(h) else np.zeros(0, np.int64)
                one, times = away[order[head]], np.diff(np.concatenate([head, [len(h)]]))
                words = pa.array([text[a:b] for a, b in zip(starts[one].tolist(), ends[one].tolist(), strict=True)], pa.binary()).cast(pa.string())
                pairs = pa.StructArray.from_arrays([words, pa.array(times, pa.int64())], names=["word", "n"])
                lists = pa.ListArray.from_arrays(pa.array(np.searchsorted(r[head], np.arange(len(n) + 1)), pa.int32()), pairs)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n + 1), pa.array(known), pa.array(sums), pa.array(tails), seqs, lists], names=names)

    schema = "doc_id long, train boolean, n_tokens long, n_known long, logs double, tail_logs double, symbols binary, far array<struct<word:string,n:long>>"
    return docs.mapInArrow(run, schema).withColumn("row", F.monotonically_increasing_id())


@dataclass
class Model:
    start: np.ndarray  # of a text
    step: np.ndarray
    emit: np.ndarray  # symbols x states

    def rest(self) -> np.ndarray:
        """The distribution of states far from any start."""
        out = np.full(len(self.start), 1 / len(self.start))
        for _ in range(64):
            out = out @ self.step
        return out / out.sum()


def first_model(unigram: np.ndarray, states: int) -> Model:
    """A fixed start near the unigram; states differ by hashed factors."""
    n = np.arange(len(unigram) * states, dtype=np.uint64)
    noise = 0.5 + (mix(n + np.uint64(77)) >> np.uint64(11)).astype(float).reshape(-1, states) / (1 << 53)
    emit = unigram[:, None] * noise
    flat = np.full(states, 1 / states)
    return Model(flat, np.full((states, states), 0.2 / states) + 0.8 * np.eye(states), emit / emit.sum(axis=0))


@dataclass
class Counts:
    start: np.ndarray
    step: np.ndarray
    emit: np.ndarray
    logs: float = 0.0  # natural log likelihood of the tokens counted

    @classmethod
    def zero(cls, symbols: int, states: int) -> Counts:
        return cls(np.zeros(states), np.zeros((states, states)), np.zeros((symbols, states)))


@dataclass
class Segments:
    """Stretches of sequences that lie one after another: begin and length with context, and which of its tokens count."""

    begin: np.ndarray
    length: np.ndarray
    lead: np.ndarray  # tokens of context before
    own: np.ndarray  # tokens that count
    opens: np.ndarray  # whether it begins where a text does

    def __len__(self) -> int:
        return len(self.begin)

    def take(self, which) -> Segments:
        return Segments(*(x[which] for x in (self.begin, self.length, self.lead, self.own, self.opens)))


def segments(bounds: np.ndarray) -> Segments:
    size = np.diff(bounds)
    parts = -(-size // SEGMENT)
    which = np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
    first, last = np.repeat(bounds[:-1], parts), np.repeat(bounds[1:], parts)
    begin = first + which * SEGMENT
    own = np.minimum(SEGMENT, last - begin)
    lead, tail = np.minimum(CONTEXT, begin - first), np.minimum(CONTEXT, last - begin - own)
    return Segments(begin - lead, lead + own + tail, lead, own, begin - lead == first)


def expect(model: Model, symbols: np.ndarray, parts: Segments, into: Counts) -> None:
    """Add the expected counts of the segments' own tokens: forward and backward recursion of all side by side."""
    parts = parts.take(np.argsort(-parts.length, kind="stable"))
    begin, length = parts.begin, parts.length
    longest = int(length[0]) if len(length) else 0
    active = np.searchsorted(-length, -np.arange(longest), "left")  # segments longer than t
    emit, step, rest = model.emit.astype(np.float32), model.step.astype(np.float32), model.rest()
    counts = lambda t, n: (t >= parts.lead[:n]) & (t < parts.lead[:n] + parts.own[:n])
    forward, seen, at = [], [], None
    for t in range(longest):
        n = active[t]
        e = emit[symbols[begin[:n] + t]]
        at = np.where(parts.opens[:n, None], model.start, rest).astype(np.float32) * e if t == 0 else (at[:n] @ step) * e
        scale = at.sum(axis=1, keepdims=True)
        at = at / scale
        into.logs += float(np.log(scale[counts(t, n), 0]).sum(dtype=np.float64))
        forward.append(at)
        seen.append(e)
    gammas, back = [None] * longest, None
    for t in range(longest - 1, -1, -1):
        n = active[t]
        now = np.ones((n, step.shape[0]), np.float32)
        if t + 1 < longest:
            m = active[t + 1]
            ahead = seen[t + 1] * back
            reached = ahead @ step.T
            norm = np.maximum((forward[t][:m] * reached).sum(axis=1, keepdims=True), 1e-30)
            into.step += step * (forward[t][:m].T @ (ahead / norm * counts(t + 1, m)[:, None]))
            now[:m] = reached / norm
        back = now
        gamma = forward[t] * back
        gammas[t] = gamma / gamma.sum(axis=1, keepdims=True) * counts(t, n)[:, None]
    if longest:
        into.start += gammas[0][parts.opens].sum(axis=0)
        flat = np.concatenate([symbols[begin[: active[t]] + t] for t in range(longest)])
        weight = np.concatenate(gammas)
        for k in range(step.shape[0]):
            into.emit[:, k] += np.bincount(flat, weight[:, k], minlength=len(into.emit))


def maximise(counts: Counts, unigram: np.ndarray) -> Model:
    """The next model; every probability keeps a small share of a fixed one, so none is zero."""
    part = lambda x, axis: (x + 0.1) / (x + 0.1).sum(axis=axis, keepdims=True)
    emit = counts.emit + unigram[:, None] * (1.0 + 1e-3 * counts.emit.sum(axis=0))
    return Model(part(counts.start, 0), part(counts.step, 1), emit / emit.sum(axis=0))


def _sequences(batch: pa.RecordBatch, column: int) -> tuple[np.ndarray, np.ndarray]:
    buf, offsets = text_buffer(batch.column(column).cast(pa.binary()).view(pa.string()))
    return np.frombuffer(buf.tobytes(), "<i2").astype(np.int64), offsets // 2


def gather(rows: DataFrame, model: Model) -> Counts:
    """Expected counts over all rows: one matrix a task, summed by symbol over the tasks."""
    n, k = model.emit.shape

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, some = Counts.zero(n, k), False
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                symbols, bounds = _sequences(whole.slice(at, 1024), 0)
                parts = segments(bounds)
                for cut in range(0, len(parts), 4096):
                    expect(model, symbols, parts.take(slice(cut, cut + 4096)), own)
                some = True
        if some:
            logs = np.zeros((1, k))
            logs[0, 0] = own.logs
            every = np.concatenate([own.emit, own.step, own.start[None], logs])
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(every))), *(pa.array(every[:, j]) for j in range(k))], names=["id", *(f"c{j}" for j in range(k))])

    columns = [f"c{j}" for j in range(k)]
    got = rows.select("symbols").mapInArrow(run, "id long, " + ", ".join(f"{c} double" for c in columns)).groupBy("id").agg(*(F.sum(c).alias(c) for c in columns)).toArrow().to_pandas()
    every = np.zeros((n + k + 2, k))
    every[got.id.to_numpy(np.int64)] = got[columns].to_numpy()
    return Counts(every[-2], every[n:-2], every[:n], float(every[-1, 0]))


def sample(rows: DataFrame, n: int) -> tuple[np.ndarray, Segments]:
    """About n segments, with their context, by the hash of (doc_id, number): symbols and segments.

    The share is fixed from the number of all segments, so that all tasks together send about n.
    """
    total = rows.agg(F.sum(F.ceil(F.col("n_tokens") / SEGMENT))).first()[0] or 1
    limit = min((1 << 63) - 1, (1 << 63) * n // int(total))
    names = ["x", "lead", "own", "opens", "s"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                batch = whole.slice(at, 1024)
                symbols, bounds = _sequences(batch, 1)
                parts = segments(bounds)
                place = parts.begin + parts.lead
                owner = np.searchsorted(bounds, place, "right") - 1
                ids = batch.column(0).fill_null(0).to_numpy().astype(np.uint64)[owner]
                x = (mix(mix(ids) + (place - bounds[owner]).astype(np.uint64)) >> np.uint64(1)).astype(np.int64)
                pick = np.flatnonzero(x <= limit)
                data = [symbols[parts.begin[i] : parts.begin[i] + parts.length[i]].astype("<i2").tobytes() for i in pick]
                some = parts.take(pick)
                yield pa.RecordBatch.from_arrays([pa.array(x[pick]), pa.array(some.lead), pa.array(some.own), pa.array(some.opens), pa.array(data, pa.binary())], names=names)

    picked = sorted(rows.select("doc_id", "symbols").mapInArrow(run, "x long, lead long, own long, opens boolean, s binary").limit(4 * n).collect())  # the limit is for rows that repeat
    data = [np.frombuffer(r.s, "<i2").astype(np.int64) for r in picked]
    length = np.array([len(d) for d in data], np.int64)
    column = lambda name, kind: np.array([r[name] for r in picked], kind)
    return np.concatenate([*data, np.zeros(0, np.int64)]), Segments(np.cumsum(length) - length, length, column("lead", np.int64), column("own", np.int64), column("opens", bool))


def train(rows: DataFrame, lex: Lexicon, states: int = STATES, n_sample: int = SAMPLE, sample_rounds: int = SAMPLE_ROUNDS, tolerance: float = TOLERANCE, most_rounds: int = MOST_ROUNDS) -> tuple[Model, list[float]]:
    """Baum-Welch: rounds on a bounded sample to start from, then over all rows; also the log likelihood a token before each of these."""
    model = first_model(lex.unigram, states)
    symbols, parts = sample(rows, n_sample)
    for _ in range(sample_rounds if len(parts) else 0):
        counts = Counts.zero(*model.emit.shape)
        for at in range(0, len(parts), 4096):
            expect(model, symbols, parts.take(slice(at, at + 4096)), counts)
        model = maximise(counts, lex.unigram)
    history: list[float] = []
    while len(history) < most_rounds:
        counts = gather(rows, model)
        history.append(counts.logs / max(1, lex.total))
        if len(history) > 1 and history[-1] - history[-2] < tolerance:
            break
        model = maximise(counts, lex.unigram)
    return model, history


def likelihood(model: Model, symbols: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """log10 probability of each whole sequence by the scaled forward recursion, all side by side."""
    length = np.diff(bounds)
    order = np.argsort(-length, kind="stable")
    begin, longest = bounds[:-1][order], int(length.max(initial=0))
    active = np.searchsorted(-length[order], -np.arange(longest), "left")
    logs, at = np.zeros(len(length)), None
    for t in range(longest):
        n = active[t]
        at = model.emit[symbols[begin[:n] + t]] * (model.start if t == 0 else at[:n] @ model.step)
        scale = at.sum(axis=1)
        at /= scale[:, None]
        logs[:n] += np.log10(scale)
    out = np.empty(len(length))
    out[order] = logs
    return out


def score(rows: DataFrame, counts: DataFrame, lex: Lexicon, model: Model) -> DataFrame:
    """Per row of encode(): n_known, base_score and score, with the far words joined with their counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            at = 0
            while at < whole.num_rows:
                sizes = np.cumsum(whole.column(1).slice(at).to_numpy())
                n = max(1, int(np.searchsorted(sizes, TOKENS, "right")))
                batch = whole.slice(at, n)
                logs = likelihood(model, *_sequences(batch, 2))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(logs)], names=["row", "forward"])
                at += n

    forward = rows.select("row", "n_tokens", "symbols").mapInArrow(run, "row long, forward double")
    far = rows.select("row", F.explode("far").alias("f")).select("row", "f.word", "f.n")
    known = join_hot(far, counts.select("word", "c"), "word", "row")
    sums = known.groupBy("row").agg(F.sum(F.col("n") * F.log10(F.col("c") + 1.0)).alias("far_logs"), F.sum("n").alias("far_known"))
    own = rows.select("row", "doc_id", "train", "n_tokens", "n_known", "logs", "tail_logs")
    every = own.join(forward, "row").join(sums, "row", "left").withColumn("far_logs", F.coalesce("far_logs", F.lit(0.0)))
    return every.select(
        "doc_id",
        (~F.col("train")).alias("held_out"),
        "n_tokens",
        (F.col("n_known") + F.coalesce("far_known", F.lit(0))).alias("n_known"),
        F.lit(lex.total).cast("long").alias("train_tokens"),
        (F.col("logs") + F.col("far_logs") - F.col("n_tokens") * F.lit(lex.base_log)).alias("base_score"),
        (F.col("forward") + F.col("tail_logs") + F.col("far_logs")).alias("score"),
    )


def language_model(docs: DataFrame, train_where) -> DataFrame:
    """Train on the rows that train_where picks and score all rows."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), train_where.alias("train"), "text")
    counts = checkpoint(count_words(docs.where("train")))
    lex = lexicon(counts)
    rows = checkpoint(encode(docs, lex))
    model, _ = train(rows.where("train"), lex)
    return score(rows, counts, lex, model)


def op6_hmm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return language_model(docs, crc32_mod("doc_id", 7) != 2)
