"""Approximate nearest neighbours by multiprobe p-stable hashing.

Vectors are scaled to length one, so the nearest by Euclidean distance are the
nearest by cosine. A table has PROJECTIONS Gaussian projections, each cut into
cells of equal width (the outer cells are open); a vector's cells are its
bucket. A query visits the perturbed buckets in order of their estimated
success, the probability that a vector at the fitted neighbour distance has
those cells given where the query's projections lie, until the buckets visited
have the fitted share of all success. Candidates of all tables are merged and
ranked by the exact cosine.

Buckets with the same first cells are a group, the unit of work; so many first
cells name a group that it has about GROUP_ROWS vectors. A query is expanded,
cheapest perturbation first, to the groups that can hold a bucket within its
limit, and sent to those alone; there it meets the buckets that exist. Groups
with more vectors, or met by more queries, than one task should have are dealt
over several tasks. Equal vectors are one entry of the index with their k + 1
smallest ids, which are all that can be among the nearest, and equal queries are
searched once; so a vector that a third of all rows share costs one row.

Fitted on a bounded sample of SAMPLE_QUERIES queries (chosen by hash), whose
true neighbours are found by comparing them with all rows: the neighbour
distance, and the smallest share in SHARES whose recall is at least FIT_RECALL.
Every vector is indexed. Queries that found fewer than k others search again
with wider limits, and at last among all vectors.

Cases: vectors that are null, zero, hold null or non-finite components or are
not of the most common length take no part, nor do rows with a null id; ties in
score go to the smaller id; of rows that repeat an id the first by components is
the query and all are candidates for others, one of them counted; with fewer
than k candidates all are returned; an empty table gives no rows; other columns
are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F
from pyspark.sql.types import FloatType

from nnfactor.llm.durable import MOST_BROADCAST, checkpoint, load

TABLES, PROJECTIONS, CELLS, WIDTH = 2, 16, 6, 1.5
SAMPLE_QUERIES, FIT_RECALL = 100, 0.94
SHARES = (0.02, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.75, 0.8, 0.85, 0.9, 0.95, 0.98, 1.0)
#: Vectors of a group, and queries that meet them in one task.
GROUP_ROWS, QUERY_ROWS = 8192, 50_000
#: Random buckets from which the cost that has a given share of the success is read.
DRAWS = 512
#: Queries that are compared side by side, and the share of visited pairs from which a whole matrix product is cheaper.
BLOCK, DENSE = 256, 0.1

_HIT = "query string, vec_id long, score double"


@dataclass(frozen=True)
class Index:
    """The projections of all tables, how many first cells name a group, and what was fitted."""

    directions: np.ndarray  # tables x dimension x projections
    offsets: np.ndarray  # tables x projections
    first: int
    distance: float = 1.0
    share: float = 1.0

    @classmethod
    def fixed(cls, dimension: int, n: int) -> Index:
        rng = np.random.default_rng(20)
        # a projection of this width tells about two bits
        first = min(PROJECTIONS, max(0, math.ceil(math.log2(max(1, n) / GROUP_ROWS) / 2)))
        return cls(rng.standard_normal((TABLES, dimension, PROJECTIONS)), rng.random((TABLES, PROJECTIONS)) * WIDTH, first)

    def cells(self, unit: np.ndarray, table: int) -> np.ndarray:
        at = np.floor((unit @ self.directions[table] + self.offsets[table]) / WIDTH).astype(np.int64)
        return np.clip(at, -CELLS // 2, CELLS // 2 - 1) + CELLS // 2

    def group(self, cells: np.ndarray) -> np.ndarray:
        return cells[:, : self.first] @ CELLS ** np.arange(self.first)

    def costs(self, unit: np.ndarray, table: int) -> np.ndarray:
        """For each query, projection and cell: minus the log probability that a neighbour is in that cell."""
        cosine = 1 - self.distance**2 / 2
        sigma = math.sqrt(max(1e-9, 1 - cosine**2)) * np.linalg.norm(self.directions[table], axis=0) / math.sqrt(unit.shape[1])
        middle = cosine * (unit @ self.directions[table]) + self.offsets[table]
        edges = (np.arange(1, CELLS) - CELLS // 2) * WIDTH
        below = _normal((edges - middle[:, :, None]) / sigma[:, None])
        whole = np.concatenate([np.zeros((*middle.shape, 1)), below, np.ones((*middle.shape, 1))], axis=2)
        return -np.log(np.maximum(np.diff(whole, axis=2), 1e-12))

    def limits(self, costs: np.ndarray) -> np.ndarray:
        """For each query the cost up to which the buckets have the wanted share of the success."""
        if self.share >= 1:
            return np.full(len(costs), np.inf)
        upto = np.cumsum(np.exp(-costs), axis=2)[:, :, :-1]
        upto /= np.maximum(1.0, upto[:, :, -1:])
        drawn = np.random.default_rng(21).random((DRAWS, PROJECTIONS))
        total = np.zeros((len(costs), DRAWS))
        for j in range(PROJECTIONS):
            cell = (drawn[None, :, j, None] > upto[:, None, j, :]).sum(axis=2)
            total += np.take_along_axis(costs[:, j, :], cell, 1)
        total.sort(axis=1)
        return np.maximum(total[:, math.ceil(self.share * DRAWS) - 1], costs.min(axis=2).sum(axis=1)) + 1e-9

    def groups(self, costs: np.ndarray, limit: float) -> np.ndarray:
        """Groups that can hold a bucket within one query's limit, cheapest first."""
        rest = costs.min(axis=1)
        code, cost = np.zeros(1, np.int64), np.full(1, rest.sum())
        for j in range(self.first):
            code = (code[:, None] + np.arange(CELLS) * CELLS**j).ravel()
            cost = (cost[:, None] + (costs[j] - rest[j])).ravel()
            near = cost <= limit
            code, cost = code[near], cost[near]
        return code[np.argsort(cost, kind="stable")]


def _normal(x: np.ndarray) -> np.ndarray:
    """Distribution function of the standard normal, to about 1e-7."""
    t = 1 / (1 + 0.2316419 * np.abs(x))
    tail = np.exp(-x * x / 2) / math.sqrt(2 * math.pi) * t * (0.319381530 + t * (-0.356563782 + t * (1.781477937 + t * (-1.821255978 + t * 1.330274429))))
    return np.where(x >= 0, 1 - tail, tail)


def _unit(v: np.ndarray) -> np.ndarray:
    scaled = v / np.abs(v).max(axis=1, keepdims=True)
    return scaled / np.linalg.norm(scaled, axis=1, keepdims=True)


def _vectors(column, kind: str) -> np.ndarray:
    return np.frombuffer(b"".join(column), kind).reshape(len(column), -1).astype(np.float64)


def _twice(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Row by row products of x and y, summed with the rounding errors of products and sums carried along."""
    total, lost = np.zeros(len(x)), np.zeros(len(x))
    split = lambda a: (lambda c: (c - (c - a), a - (c - (c - a))))(a * 134217729.0)
    for j in range(x.shape[1]):
        a, b = x[:, j], y[:, j]
        p = a * b
        (ah, al), (bh, bl) = split(a), split(b)
        wrong = ((ah * bh - p) + ah * bl + al * bh) + al * bl
        s = total + p
        back = s - total
        lost += ((total - (s - back)) + (p - back)) + wrong
        total = s
    return total + lost


def cosine(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Cosines of the rows of x and y in double precision; sums are rounded once, so equal vectors give equal scores."""
    x, y = x / np.abs(x).max(axis=1, keepdims=True), y / np.abs(y).max(axis=1, keepdims=True)
    return np.clip(_twice(x, y) / np.sqrt(_twice(x, x) * _twice(y, y)), -1.0, 1.0)


def usable(rows: DataFrame, id_column: str = "vec_id", vector: str = "embedding") -> tuple[DataFrame, str]:
    """vec_id and v (the components as binary numbers) of the rows that take part, each once; and the kind of number."""
    single = isinstance(rows.schema[vector].dataType.elementType, FloatType)
    kind, number = ("<f4", "float") if single else ("<f8", "double")
    rows = rows.select(F.col(id_column).cast("long").alias("vec_id"), F.col(vector).cast(f"array<{number}>").alias("v")).where("vec_id is not null and v is not null and size(v) > 0")
    finite = f"forall(v, x -> x is not null and not isnan(x) and abs(x) < {number}('Infinity')) and exists(v, x -> x <> 0)"
    rows = rows.where(finite)
    common = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    size = common["n"] if common is not None else 1

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data = b.column(1).flatten().to_numpy(zero_copy_only=False).astype(kind).tobytes()
            width = size * int(kind[-1])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([data[i * width : (i + 1) * width] for i in range(b.num_rows)], pa.binary())], names=["vec_id", "v"])

    return rows.where(F.size("v") == size).mapInArrow(pack, "vec_id long, v binary").dropDuplicates(["vec_id", "v"]), kind


def true_neighbours(classes: DataFrame, queries: list[bytes], kind: str, k: int) -> pd.DataFrame:
    """number of the query, score and v of the k nearest of all other classes, for a bounded list of queries."""
    unit = _unit(_vectors(queries, kind))

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v = b.column(0).to_pylist()
            if not v:
                continue
            scores = unit @ _unit(_vectors(v, kind)).T
            most = min(k + 1, len(v))
            top = np.argpartition(-scores, most - 1, axis=1)[:, :most]
            rows = [(q, float(scores[q, i]), v[i]) for q in range(len(unit)) for i in top[q] if v[i] != queries[q]]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.float64()), pa.array([r[2] for r in rows], pa.binary())], names=["q", "score", "v"])

    found = classes.select("v").mapInArrow(near, "q int, score double, v binary")
    order = W.partitionBy("q").orderBy(F.desc("score"), "v")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).toPandas()


def fit(classes: DataFrame, kind: str, k: int) -> Index | None:
    """Neighbour distance and share of success from a bounded sample of queries; None without vectors."""
    n = classes.count()
    if not n:
        return None
    share = int(min(1.0, SAMPLE_QUERIES / n) * (1 << 30))
    got = [bytes(r.v) for r in classes.where(F.pmod(F.xxhash64("v"), F.lit(1 << 30)) <= share).select("v").orderBy("v").limit(2 * SAMPLE_QUERIES).collect()]
    got = got or [bytes(r.v) for r in classes.select("v").orderBy("v").limit(1).collect()]
    unit = _unit(_vectors(got, kind))
    index = Index.fixed(unit.shape[1], n)
    near = true_neighbours(classes, got, kind, k)
    if not len(near):
        return index
    far = near.groupby("q").score.min().to_numpy()
    index = replace(index, distance=float(np.quantile(np.sqrt(np.maximum(1e-6, 2 - 2 * far)), 0.5)))
    owner, other = near.q.to_numpy(np.int64), _unit(_vectors(near.v, kind))
    for share in SHARES:
        index, found = replace(index, share=share), np.zeros(len(owner), bool)
        for t in range(TABLES):
            costs, cells = index.costs(unit, t), index.cells(other, t)
            own = sum(costs[owner, j, cells[:, j]] for j in range(PROJECTIONS))
            found |= own <= index.limits(costs)[owner]
        if found.mean() >= FIT_RECALL:
            break
    return index


def _best(scores: np.ndarray, ids: np.ndarray, k: int) -> list[np.ndarray]:
    """Places of the k largest scores above -2 in each row, ties to the smaller id."""
    scores = np.round(scores, 12)
    k = min(k, scores.shape[1])
    edge = -np.partition(-scores, k - 1, axis=1)[:, k - 1]
    out = []
    for row, least in zip(scores, edge, strict=True):
        near = np.flatnonzero((row >= least) & (row > -2))
        out.append(near[np.lexsort((ids[near], -row[near]))][:k])
    return out


def _parts(rows: DataFrame, most: int, name: str) -> DataFrame:
    """grp and the number of tasks that its rows are dealt over, for groups with more than `most` rows."""
    return rows.groupBy("t", "grp").agg(F.ceil(F.count("*") / most).cast("int").alias(name)).where(F.col(name) > 1)


def search(classes: DataFrame, queries: DataFrame, index: Index, kind: str, k: int) -> DataFrame:
    """query (hex digest), vec_id, score of the best k + 1 of each group that a query visits."""
    tables = range(TABLES if index.share < 1 else 1)

    def place(batches):
        for pdf in batches:
            if len(pdf):
                unit = _unit(_vectors(pdf.v, kind))
                for t in tables:
                    cells = index.cells(unit, t)
                    yield pd.DataFrame({"t": t, "grp": index.group(cells), "bucket": [c.tobytes() for c in cells.astype(np.uint8)], "ids": pdf.ids, "v": pdf.v})

    def send(batches):
        for pdf in batches:
            for at in range(0, len(pdf), BLOCK):
                part = pdf.iloc[at : at + BLOCK]
                unit = _unit(_vectors(part.v, kind)) if len(part) else None
                for t in tables:
                    costs = index.costs(unit, t)
                    limits = index.limits(costs)
                    visit = [index.groups(c, x) for c, x in zip(costs, limits, strict=True)]
                    q = np.repeat(np.arange(len(part)), [len(x) for x in visit])
                    yield pd.DataFrame({"t": t, "grp": np.concatenate(visit), "query": part["query"].to_numpy()[q], "v": part.v.to_numpy()[q], "lim": limits[q]})

    def compare(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(left) and len(right):
            t = int(left.t.iloc[0])
            buckets, slot = np.unique(np.frombuffer(b"".join(right.bucket), np.dtype((np.void, PROJECTIONS))), return_inverse=True)
            cells = np.frombuffer(buckets.tobytes(), np.uint8).reshape(len(buckets), -1)
            hot = np.zeros((len(buckets), PROJECTIONS * CELLS), np.float32)
            hot[np.arange(len(buckets))[:, None], np.arange(PROJECTIONS) * CELLS + cells] = 1
            raw, ids = _vectors(right.v, kind), [np.asarray(x, np.int64) for x in right.ids]
            unit, lead = _unit(raw), np.array([x[0] for x in ids])
            for at in range(0, len(left), BLOCK):
                part = left.iloc[at : at + BLOCK]
                raw_q = _vectors(part.v, kind)
                unit_q = _unit(raw_q)
                cost = index.costs(unit_q, t).reshape(len(part), -1).astype(np.float32) @ hot.T
                visit = (cost <= part.lim.to_numpy()[:, None] + 1e-4)[:, slot.reshape(-1)]
                if visit.mean() > DENSE:
                    scores = np.where(visit, unit_q @ unit.T, -2.0)
                else:
                    scores = np.full(visit.shape, -2.0)
                    for i in range(len(part)):
                        here = np.flatnonzero(visit[i])
                        scores[i, here] = unit[here] @ unit_q[i]
                best = _best(scores, lead, k + 1)
                i, j = np.repeat(np.arange(len(part)), [len(b) for b in best]), np.concatenate(best)
                exact, names = cosine(raw_q[i], raw[j]) if len(j) else np.zeros(0), part["query"].to_numpy()
                for a, b, s in zip(i.tolist(), j.tolist(), exact.tolist(), strict=True):
                    out += [(names[a], int(x), s) for x in ids[b]]
        found = pd.DataFrame(out, columns=["query", "vec_id", "score"])
        return found.sort_values(["query", "score", "vec_id"], ascending=[True, False, True]).drop_duplicates(["query", "vec_id"]).groupby("query").head(k + 1)

    data = checkpoint(classes.mapInPandas(place, "t int, grp long, bucket binary, ids array<long>, v binary"))
    asked = checkpoint(queries.mapInPandas(send, "t int, grp long, query string, v binary, lim double"))
    key = ["t", "grp"]
    parts = checkpoint(_parts(data, GROUP_ROWS, "a").join(_parts(asked, QUERY_ROWS, "b"), key, "full"))
    few = parts.count()
    if few:  # rows of one side are dealt by hash, those of the other go to each part
        parts = parts.select(*key, F.coalesce("a", F.lit(1)).alias("a"), F.coalesce("b", F.lit(1)).alias("b"))
        parts = F.broadcast(parts) if few <= MOST_BROADCAST else parts
        one = F.lit(1)
        data = data.join(parts, key, "left").withColumn("x", F.pmod(F.xxhash64("v"), F.coalesce("a", one)).cast("int")).withColumn("y", F.explode(F.sequence(F.lit(0), F.coalesce("b", one) - 1))).drop("a", "b")
        asked = asked.join(parts, key, "left").withColumn("y", F.pmod(F.xxhash64("query"), F.coalesce("b", one)).cast("int")).withColumn("x", F.explode(F.sequence(F.lit(0), F.coalesce("a", one) - 1))).drop("a", "b")
        key = [*key, "x", "y"]
    return asked.groupBy(*key).cogroup(data.groupBy(*key)).applyInPandas(compare, _HIT)


def nearest(rows: DataFrame, is_query, k: int = 5) -> DataFrame:
    """query_id, rank, vec_id, score of the k nearest other rows found for each row that is_query picks."""
    usable_rows, kind = usable(rows)
    vectors = checkpoint(usable_rows)
    # of equal vectors the k + 1 smallest ids are enough; tasks drop the others before the shuffle
    kept = vectors.withColumn("n", F.row_number().over(W.partitionBy("v").orderBy("vec_id"))).where(F.col("n") <= k + 1)
    classes = checkpoint(kept.groupBy("v").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")))
    asked = checkpoint(vectors.where(is_query).groupBy("vec_id").agg(F.min("v").alias("v")).withColumn("query", F.md5("v")))
    index = fit(classes, kind, k)
    if index is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    queries = checkpoint(asked.groupBy("query").agg(F.first("v").alias("v")))
    found, short = None, queries
    for wider in (index, replace(index, distance=max(index.distance, 1.25), share=0.95), replace(index, share=1.0)):
        more = checkpoint(search(classes, short, wider, kind, k))
        found = more if found is None else found.unionByName(more)
        enough = more.groupBy("query").agg(F.count_distinct("vec_id").alias("n")).where(F.col("n") > k).select("query")
        short = checkpoint(short.join(enough, "query", "left_anti"))
        if wider.share >= 1 or short.isEmpty():
            break
    best = found.groupBy("query", "vec_id").agg(F.max("score").alias("score"))
    best = best.withColumn("n", F.row_number().over(W.partitionBy("query").orderBy(F.desc("score"), "vec_id"))).where(F.col("n") <= k + 1).drop("n")
    # a query vector that many rows share: its rows are dealt over tasks, its few results go to each
    parts = F.broadcast(asked.groupBy("query").agg(F.ceil(F.count("*") / QUERY_ROWS).cast("int").alias("parts")).where("parts > 1"))  # at most one for QUERY_ROWS queries
    deal = F.coalesce("parts", F.lit(1))
    asked = asked.select(F.col("vec_id").alias("query_id"), "query").join(parts, "query", "left").withColumn("part", F.pmod(F.xxhash64("query_id"), deal).cast("int")).drop("parts")
    best = best.join(parts, "query", "left").withColumn("part", F.explode(F.sequence(F.lit(0), deal - 1))).drop("parts")
    every = asked.join(best, ["query", "part"]).where("vec_id <> query_id")
    order = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return every.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op3_multiprobe_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(load(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)
