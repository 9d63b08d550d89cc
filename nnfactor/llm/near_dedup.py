"""MinHash near-dedup with an LSH forest.

Each distinct shingle set gets one MinHash signature, cut into `TREES` keys of
eight values. A tree is the order of its keys; sets with a common prefix are
neighbours in it. Depth adapts to the region: groups that share three values
are candidates as they are where they are small, and where they are crowded the
prefix grows to five and to eight values.

Candidates are not all pairs of a group. First each set meets the first of its
group at every depth and, in crowded regions, its next neighbour in the tree's
order. What these confirmed links leave apart meets again: all pairs of
different components within a small group, and in a crowded one the set that has
most links so far. What is apart even then is compared as a whole: every pair of
different components in a crowded group of three values, in blocks, by length
and signature, and where these agree by its sets. So no pair that shares three values stays untried, but for pairs
in one component and, with a chance of MISS each, those whose signatures agree
far less than their similarity asks for.
A link is confirmed on the full shingle sets (64-bit shingle hashes).

Equal sets are one node from the start, so thousands of copies cost one row
each; nodes have numbers of their own, so ids that repeat with other texts keep
apart. Pairs whose sizes rule a link out are dropped before any set moves. Sets
of candidates are made anew from the texts; the candidates' ids are broadcast
for that only up to MOST_BROADCAST of them, beyond it they are joined by
shuffle. A set that very many pairs ask for is sent to several tasks.

Cases: null text or no word: an empty set, linked with nothing, its own
component; fewer words than a shingle: the whole sequence is one shingle; null
id: the row's component is its class's smallest id, and it is kept only if all
ids of its component are null; rows that repeat an id are judged each by its
text; of rows that repeat id and text, and of several texts under one id, one
row stays in keep_one(); an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

from nnfactor.llm.durable import MOST_BROADCAST, TASK_ROWS, checkpoint, compact, discard, gather, join_hot, load, shared
from nnfactor.llm.text_arrays import LOWER, SPACE, mix, slices, text_buffer, word_hashes, word_spans

TREES, DEPTH, LEVELS = 16, 8, (3, 5, 8)
#: Groups of at most so many sets are compared pair by pair.
SMALL_GROUP = 24
#: Crowded groups are compared as a whole in blocks of about so many sets and so many bytes of them.
BLOCK_SETS, BLOCK_BYTES = 2048, 32 << 20
#: Chance that the signatures of a pair at the limit agree too little for it to be tried.
MISS = 1e-9
#: Pairs that ask for one set in one task.
MOST_PAIRS = 4096
#: Shingles that one block of MinHash values is made from.
BLOCK = 2048

_GOLD = np.uint64(0x9E3779B97F4A7C15)
_FACTORS = mix(np.arange(1, TREES * DEPTH + 1, dtype=np.uint64) * _GOLD) | np.uint64(1)
_SHIFTS = mix(np.arange(1001, TREES * DEPTH + 1001, dtype=np.uint64) * _GOLD)


def shingle_sets(text: pa.Array, k: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    buf, offsets = text_buffer(text)
    buf = LOWER[buf]
    starts, ends, before = word_spans(buf, offsets, SPACE)
    words = word_hashes(buf, starts, ends)
    factors = mix(np.arange(1, k + 1, dtype=np.uint64) * _GOLD) | np.uint64(1)
    m = max(0, len(words) - k + 1)
    key = np.zeros(m, np.uint64)
    for j in range(k):
        key += words[j : j + m] * factors[j]
    key = mix(key)
    out = []
    for a, b in zip(before[:-1].tolist(), before[1:].tolist(), strict=True):
        if b - a >= k:
            out.append(np.unique(key[a : b - k + 1]))
        elif b > a:
            out.append(mix((words[a:b] * factors[: b - a]).sum(keepdims=True) + np.uint64(b - a)))
        else:
            out.append(key[:0])
    return out


def signature(shingles: np.ndarray) -> bytes:
    """TREES keys of DEPTH 16-bit values."""
    low = np.full(TREES * DEPTH, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(shingles), BLOCK):
        values = np.multiply.outer(_FACTORS, shingles[at : at + BLOCK])
        values += _SHIFTS[:, None]
        np.minimum(low, values.min(axis=1), out=low)
    return (mix(low) >> np.uint64(48)).astype(">u2").tobytes()


def measure(docs: DataFrame, k: int) -> DataFrame:
    """doc_id, n_shingles, the set's 128-bit digest (hi, lo; null for an empty set) and its signature."""
    names = ["doc_id", "n_shingles", "hi", "lo", "sig"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                sets = shingle_sets(batch.column(1), k)
                digest = np.frombuffer(b"".join(xxhash.xxh3_128_digest(s.tobytes()) for s in sets), "<i8").reshape(-1, 2)
                empty = np.array([not len(s) for s in sets])
                sig = pa.array([signature(s) if len(s) else None for s in sets], pa.binary())
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(s) for s in sets], pa.int64()), *(pa.array(digest[:, i], pa.int64(), mask=empty) for i in (0, 1)), sig], names=names)

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, "doc_id long, n_shingles long, hi long, lo long, sig binary")


def full_sets(docs: DataFrame, nodes: DataFrame, k: int) -> DataFrame:
    """node and its shingle set (binary), from the texts of the documents that nodes (node, doc, hi, lo) name."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole):
                sets = [s.tobytes() for s in shingle_sets(batch.column(0), k)]
                digest = np.frombuffer(b"".join(xxhash.xxh3_128_digest(s) for s in sets), "<i8").reshape(-1, 2)
                first = np.unique(digest, axis=0, return_index=True)[1]  # copies side by side are sent once
                yield pa.RecordBatch.from_arrays([*(pa.array(digest[first, i]) for i in (0, 1)), pa.array([sets[i] for i in first], pa.binary())], names=["hi", "lo", "members"])

    rows = docs.selectExpr("cast(doc_id as long) doc", "text").join(shared(nodes.select("doc").distinct()), "doc", "left_semi")
    found = rows.select("text").mapInArrow(run, "hi long, lo long, members binary").join(shared(nodes.select("node", "hi", "lo")), ["hi", "lo"])
    return found.groupBy("node").agg(F.first("members").alias("members"))


def _similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets have 100 * intersection >= percent * union."""
    if percent * max(len(x), len(y)) > 100 * min(len(x), len(y)):
        return False
    both = np.concatenate([x, y])
    both.sort(kind="stable")
    common = int((both[1:] == both[:-1]).sum())
    return 100 * common >= percent * (len(x) + len(y) - common)


def confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets have 100 * intersection >= percent * union."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sides = zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)
            keep = np.array([_similar(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), percent) for x, y in sides], bool)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(keep)), batch.column(1).filter(pa.array(keep))], names=["a", "b"])

    left, right = sets.select(F.col("node").alias("a"), F.col("members").alias("left")), sets.select(F.col("node").alias("b"), F.col("members").alias("right"))
    pairs = compact(pairs)
    met = join_hot(join_hot(pairs, right, "b", "a", MOST_PAIRS), left, "a", "b", MOST_PAIRS)
    return met.select("a", "b", "left", "right").mapInArrow(run, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """node and the smallest node of its component, for each node of a link (a, b).

    Alternates large and small stars until nothing changes; hubs are joined with
    their minimum, never gathered.
    """
    written = checkpoint(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    state = lambda: tuple(written.agg(F.count("*"), F.expr("bit_xor(xxhash64(u, v))")).first())
    ends = lambda e, *pairs: e.select(F.explode(F.array(*(F.struct(F.col(x).alias("u"), F.col(y).alias("v")) for x, y in pairs))).alias("e")).select("e.u", "e.v")
    told = state()
    while True:
        both = ends(gather(written, told[0]), "uv", "vu")
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        if told[0] <= TASK_ROWS:
            large = large.coalesce(1)  # it is one task's already; a merge join's output does not say so
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        before, written = written, checkpoint(ends(large.join(low, "u"), "vm", "um").where("u <> v").distinct())
        discard(before)
        now = state()
        if now == told:
            break
        told = now
    return ends(gather(written, told[0]), "uv", "vv").distinct().toDF("node", "comp")


def _crowd(rows: DataFrame, depth: int) -> DataFrame:
    """Rows (tree, key, node, size) that share a prefix of `depth` values with others: with prefix, group size and first node."""
    rows = rows.select("tree", "key", "node", "size", F.expr(f"substring(key, 1, {2 * depth})").alias("prefix"))
    # written, so that the join below reads two plain shuffles and a crowded prefix can be split over tasks
    groups = compact(rows.groupBy("tree", "prefix").agg(F.count("*").alias("n"), F.min(F.struct("node", "size")).alias("pivot")).where("n > 1"))
    return rows.join(groups, ["tree", "prefix"])


def _pairs(rows: DataFrame, a: str, b: str, percent: int) -> DataFrame:
    """Pairs (a, b), the smaller number first, of two columns of structs (node, size) whose sizes allow a link."""
    some = rows.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x.node <> y.node")
    some = some.where(percent * F.greatest("x.size", "y.size") <= 100 * F.least("x.size", "y.size"))
    return some.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b"))


def candidate_groups(sets: DataFrame) -> list[DataFrame]:
    """For each level the rows of groups, deeper ones only for regions that are crowded above."""
    trees = sets.select("node", "size", "sig", F.explode(F.sequence(F.lit(0), F.lit(TREES - 1))).alias("tree")).select("tree", "node", "size", F.expr(f"substring(sig, tree * {2 * DEPTH} + 1, {2 * DEPTH})").alias("key"))
    levels = [compact(_crowd(trees, LEVELS[0]))]
    for depth in LEVELS[1:]:
        levels.append(compact(_crowd(levels[-1].where(F.col("n") > SMALL_GROUP), depth)))
    return levels


def beside(rows: DataFrame, depth: int) -> DataFrame:
    """Neighbours in the order of each tree's keys that share `depth` values, as structs x and y.

    The order is dealt over tasks by ranges; the last row of each task meets the first of the next.
    """
    order = ["tree", "key", "node"]
    schema = "x struct<node:long,size:long>, y struct<node:long,size:long>, task int, last boolean, tree int, prefix binary"
    pair = pa.struct([("node", pa.int64()), ("size", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, end, opened = TaskContext.get().partitionId(), None, False

        def edge(row: tuple, last: bool) -> pa.RecordBatch:
            tree, prefix, node, size = row
            one = pa.array([{"node": node, "size": size}], pair)
            return pa.RecordBatch.from_arrays([one, pa.nulls(1, pair), pa.array([task], pa.int32()), pa.array([last]), pa.array([tree], pa.int32()), pa.array([prefix], pa.binary())], names=names)

        names = ["x", "y", "task", "last", "tree", "prefix"]
        for b in batches:
            if not b.num_rows:
                continue
            tree, node, size = (b.column(i).to_pylist() for i in (0, 2, 3))
            prefix = [k[: 2 * depth] for k in b.column(1).to_pylist()]
            here = list(zip(tree, prefix, node, size, strict=True))
            if not opened:
                yield edge(here[0], False)
                opened = True
            chain = here if end is None else [end, *here]
            met = [(x, y) for x, y in zip(chain, chain[1:], strict=False) if x[:2] == y[:2]]
            end, n = here[-1], len(met)
            sides = [pa.array([{"node": m[i][2], "size": m[i][3]} for m in met], pair) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([*sides, pa.nulls(n, pa.int32()), pa.nulls(n, pa.bool_()), pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary())], names=names)
        if end is not None:
            yield edge(end, True)

    sorted_ = rows.select(*order, "size").repartitionByRange(*order).sortWithinPartitions(*order)
    found = checkpoint(sorted_.select("tree", "key", "node", "size").mapInArrow(run, schema))
    edges = found.where("task is not null")  # two a task
    next_ = F.struct(*(F.lead(c).over(W.orderBy("task", "last")).alias(c) for c in ("x", "task", "tree", "prefix")))
    across = edges.withColumn("next", next_).where("last and next.tree = tree and next.prefix = prefix").select("x", F.col("next.x").alias("y"))
    return found.where("task is null").select("x", "y").unionByName(across)


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def least_agreements(percent: int) -> int:
    """So many of the signature's values agree in all but MISS of the pairs at the limit."""
    n, p, total = TREES * DEPTH, percent / 100, 0.0
    for x in range(n + 1):
        total += math.comb(n, x) * p**x * (1 - p) ** (n - x)
        if total > MISS:
            return x
    return n


def left_links(rows: DataFrame, sets: DataFrame, members: DataFrame, percent: int) -> DataFrame:
    """Confirmed links (a, b) between different components in the groups of rows (tree, prefix, node, comp).

    Blocks of a group meet block by block, with their sets, so a set moves once
    for each block and not once for each pair. Components larger than a block
    have blocks of their own, which never meet one another. A pair is tried by
    the first tree that has it in a group, and only while its task has not found
    its components linked.
    """
    group = ["tree", "prefix"]
    rows = checkpoint(rows.join(sets.select("node", "size", "sig"), "node"))
    sizes = rows.groupBy(*group, "comp").agg(F.count("*").alias("n"), F.sum("size").alias("s"))
    many = (F.col("n") > BLOCK_SETS) | (8 * F.col("s") > BLOCK_BYTES)
    sizes = sizes.withColumn("own", F.when(many, F.col("comp").cast("string")).otherwise(""))
    mixed = sizes.groupBy(*group).agg(F.count("*").alias("n_comps"), *(F.sum(F.when(F.col("own") == "", F.col(c))).alias(f"mixed_{c}") for c in "ns")).where("n_comps > 1")
    of = lambda c: F.when(F.col("own") == "", F.col(f"mixed_{c}")).otherwise(F.col(c))
    parts = F.ceil(F.greatest(of("n") / BLOCK_SETS, 8 * of("s") / BLOCK_BYTES))
    sizes = checkpoint(sizes.join(mixed, group).select(*group, "comp", "own", parts.alias("parts")))
    placed = rows.join(sizes, [*group, "comp"]).withColumn("part", F.pmod(F.xxhash64("node"), "parts")).drop("parts")
    placed = checkpoint(placed.join(members, "node"))
    blocks = placed.select(*group, F.struct("own", "part").alias("block")).distinct()
    both = blocks.withColumnRenamed("block", "x").join(blocks.withColumnRenamed("block", "y"), group).where("x <= y and not (x.own = y.own and x.own <> '')")
    both = checkpoint(both)
    rows = placed.withColumn("block", F.struct("own", "part")).drop("own", "part")
    sent = rows.withColumnRenamed("block", "x").join(both, [*group, "x"]).withColumn("side", F.lit(0))
    sent = sent.unionByName(rows.withColumnRenamed("block", "y").join(both.where("x <> y"), [*group, "y"]).withColumn("side", F.lit(1)))
    floor = least_agreements(percent)

    def run(table: pa.Table) -> pa.Table:
        tree = table.column("tree")[0].as_py()
        node, comp, size, side = (table.column(n).to_numpy() for n in ("node", "comp", "size", "side"))
        sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), ">u2").reshape(len(node), -1).astype(np.uint16)
        shingles = [np.frombuffer(x, np.uint64) for x in table.column("members").to_pylist()]
        root = {c: c for c in np.unique(comp).tolist()}

        def find(c: int) -> int:
            while root[c] != c:
                root[c] = c = root[root[c]]
            return c

        left = np.flatnonzero(side == 0)
        right = np.flatnonzero(side == 1) if side.any() else left
        found = []
        for at in range(0, len(left), 128):
            i = left[at : at + 128]
            may = comp[i][:, None] != comp[right]
            if right is left:
                may &= node[i][:, None] < node[right]
            may &= percent * np.maximum.outer(size[i], size[right]) <= 100 * np.minimum.outer(size[i], size[right])
            if not may.any():
                continue
            agree = np.zeros(may.shape, np.int16)
            for t in range(TREES):
                together = np.ones(may.shape, bool)
                for c in range(t * DEPTH, (t + 1) * DEPTH):
                    same = sig[i, c][:, None] == sig[right, c]
                    agree += same
                    if c < t * DEPTH + LEVELS[0]:
                        together &= same
                if t < tree:
                    may &= ~together
            x, y = np.nonzero(may & (agree >= floor))
            order = np.argsort(-agree[x, y], kind="stable")  # the likeliest first
            for p, q in zip(i[x[order]].tolist(), right[y[order]].tolist(), strict=True):
                u, v = find(int(comp[p])), find(int(comp[q]))
                if u != v and _similar(shingles[p], shingles[q], percent):
                    found.append((min(node[p], node[q]), max(node[p], node[q])))
                    root[max(u, v)] = min(u, v)
        return pa.table({c: pa.array([f[n] for f in found], pa.int64()) for n, c in enumerate("ab")})

    return sent.groupBy(*group, "x", "y").applyInArrow(run, "a long, b long")


def find_links(docs: DataFrame, sets: DataFrame, k: int, percent: int) -> DataFrame:
    """Confirmed links (a, b) between nodes that give the components of the similarity graph."""
    levels = candidate_groups(sets)
    nodes = checkpoint(sets.join(levels[0].select("node").distinct(), "node", "left_semi").select("node", "doc", "hi", "lo"))
    members = checkpoint(full_sets(docs, nodes, k))
    members = gather(members, *members.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("members")), F.lit(0))).first())
    stars = [_pairs(x.withColumn("own", F.struct("node", "size")), "own", "pivot", percent) for x in levels]
    first = checkpoint(confirm(_union([*stars, _pairs(beside(levels[1], LEVELS[1]), "x", "y", percent)]).distinct(), members, percent))

    comp = components(first)
    named = [x.join(comp, "node", "left").withColumn("comp", F.coalesce("comp", "node")).withColumn("level", F.lit(i)) for i, x in enumerate(levels)]
    group = ["level", "tree", "prefix"]
    rows = compact(_union(named).select(*group, "n", "comp", F.struct("node", "size").alias("own")))
    split = compact(rows.groupBy(*group).agg(F.min("comp").alias("c"), F.max("comp").alias("d")).where("c <> d"))
    left = compact(rows.join(split, group))
    small = left.where(F.col("n") <= SMALL_GROUP).select(*group, "comp", "own")
    pairs = _pairs(small.alias("x").join(small.alias("y"), group).where("x.own.node < y.own.node and x.comp <> y.comp").select(F.col("x.own").alias("p"), F.col("y.own").alias("q")), "p", "q", percent)
    crowded = left.where(F.col("n") > SMALL_GROUP)
    degree = first.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count("*").alias("degree"))
    linked = crowded.withColumn("node", F.col("own.node")).join(degree, "node", "left").withColumn("degree", F.coalesce("degree", F.lit(0)))
    hub = compact(linked.groupBy(*group).agg(F.max(F.struct("degree", "own", "comp")).alias("h")).select(*group, F.col("h.own").alias("hub"), F.col("h.comp").alias("hub_comp")))
    more = _pairs(crowded.join(hub, group).where("comp <> hub_comp"), "own", "hub", percent)
    second = checkpoint(confirm(pairs.unionByName(more).distinct(), members, percent))

    links = first.unionByName(second)
    wide = crowded.where("level = 0").select("tree", "prefix", F.col("own.node").alias("node"))
    if wide.isEmpty():
        return links
    wide = wide.join(components(links), "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    return links.unionByName(checkpoint(left_links(compact(wide), sets, members, percent)))


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (smallest doc_id reachable over links) and kept."""
    return _judged(docs, k, percent).drop("hi", "lo")


def _judged(docs: DataFrame, k: int, percent: int) -> DataFrame:
    rows = compact(measure(docs, k))  # at most TASK_ROWS signatures a task, TREES slim rows of each
    some = rows.where("hi is not null")
    sets = some.groupBy("hi", "lo").agg(F.min("doc_id").alias("doc"), F.first("n_shingles").alias("size"), F.first("sig").alias("sig"))
    sets = checkpoint(sets.withColumn("node", F.monotonically_increasing_id()))  # written, so numbers stay
    links = find_links(docs, sets.where("doc is not null"), k, percent)
    named = sets.select("hi", "lo", "doc", "node").join(components(links), "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    named = checkpoint(named.select("hi", "lo", "doc", "comp"))
    least = named.groupBy("comp").agg(F.min("doc").alias("component_id"))
    classes = named.join(least, "comp").select("hi", "lo", "component_id")
    judged = some.join(classes, ["hi", "lo"]).select("doc_id", "n_shingles", "component_id", "hi", "lo")
    alone = rows.where("hi is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"), "hi", "lo")
    return judged.unionByName(alone).withColumn("kept", F.expr("doc_id <=> component_id"))


def keep_one(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """The rows of docs with one document of each component.

    Rows whose id is null or stands on several rows are told by their sets: one
    row stays for each id and set that is kept.
    """
    judged = checkpoint(_judged(docs, k, percent))
    odd = checkpoint(judged.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").select("doc_id"))
    gone = judged.where("not kept and doc_id is not null").select("doc_id").join(shared(odd), "doc_id", "left_anti")
    plain = docs.join(shared(checkpoint(gone)), "doc_id", "left_anti")
    if odd.isEmpty() and judged.where("doc_id is null").isEmpty():
        return plain
    plain = plain.where("doc_id is not null").join(shared(odd), "doc_id", "left_anti")
    name = lambda hi, lo: F.concat_ws("|", F.coalesce(F.col("doc_id").cast("string"), F.lit("-")), F.coalesce(hi, F.lit(0)), F.coalesce(lo, F.lit(0)))
    kept = judged.where("kept").select(name(F.col("hi"), F.col("lo")).alias("_key")).distinct()
    rest = docs.join(shared(odd), "doc_id", "left_semi").select(*docs.columns).unionByName(docs.where("doc_id is null"))
    rest = rest.withColumn("_set", _digests(k)("text")).withColumn("_key", name(F.col("_set.hi"), F.col("_set.lo")))
    return plain.select(*docs.columns).unionByName(rest.join(shared(checkpoint(kept)), "_key", "left_semi").dropDuplicates(["_key"]).select(*docs.columns))


def _digests(k: int):
    """A text's set digest, as measure() gives it (0, 0 for an empty set)."""

    @F.pandas_udf("hi long, lo long")
    def digest(text: pd.Series) -> pd.DataFrame:
        sets = shingle_sets(pa.array(text, pa.string()), k)
        found = np.frombuffer(b"".join(xxhash.xxh3_128_digest(s.tobytes()) for s in sets), "<i8").reshape(-1, 2).copy()
        found[[not len(s) for s in sets]] = 0
        return pd.DataFrame(found, columns=["hi", "lo"])

    return digest


def op9_lsh_forest_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(load(spark, sf_dir, "documents"), 3, 85)
