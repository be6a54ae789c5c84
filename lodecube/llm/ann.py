"""Approximate nearest neighbours by largest inner product: vantage-point trees, one per shard.

Inner products become distances by one more coordinate: with M the largest norm, x gets sqrt(M*M - x.x) and a query 0,
and then the order of distances from the query, scaled to norm M, is the order of inner products. Vectors are dealt to
shards by the nearest of a bounded number of pivots, so shards are compact where the data are; cells of many vectors,
such as one very common vector, are split by hash. Each shard's tree is built once and written. Its nodes keep the
nearest and farthest distance of either side from the vantage point.

Every query first searches the shard of its own pivot. The k-th best distance found there then rules out other shards as
a whole, by their distances from their pivots, before anything is sent to them, and sides of their trees. A side or shard
is skipped if its triangle-inequality bound times ``relax`` exceeds the k-th best distance. With ``relax`` = 1 the search
is exact; larger factors skip more. All queries of a block walk a tree together.

Scores are computed in double precision on the original vectors, in an order that depends on nothing else, so equal
vectors get equal scores and ties go to the smaller id.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .workspace import materialize

LEAF = 192
SHARD_ROWS = 16_384  # about; a shard of 64 numbers a vector is 8 MB
QUERY_ROWS = 4_096
MAX_PIVOTS = 256  # of each length of vectors
NO_ID = np.iinfo(np.int64).max


class VantageTree:
    """A tree over rows of ``points`` (already with the additional coordinate)."""

    def __init__(self, points: np.ndarray, leaf: int = LEAF, seed: int = 0):
        self.points, self.leaf, self.rng = points, leaf, np.random.default_rng(seed)
        self.root = self._build(np.arange(len(points)))

    def _build(self, rows: np.ndarray):
        if len(rows) <= self.leaf:
            return rows
        # of a few candidates, the one that spreads the distances most
        trial = self.rng.choice(rows, min(8, len(rows)), replace=False)
        probe = self.rng.choice(rows, min(256, len(rows)), replace=False)
        spread = [np.linalg.norm(self.points[probe] - self.points[t], axis=1).std() for t in trial]
        vantage = int(trial[int(np.argmax(spread))])
        d = np.linalg.norm(self.points[rows] - self.points[vantage], axis=1)
        order = np.argsort(d, kind="stable")  # halves by rank, so that equal points split too
        half = len(rows) // 2
        sides = []
        for part in (order[:half], order[half:]):
            sides.append((d[part].min(), d[part].max(), self._build(rows[part])))
        return vantage, sides

    def search(self, queries: np.ndarray, collector: Collector, relax: float) -> None:
        self._walk(self.root, queries, np.arange(len(queries)), collector, relax)

    def _walk(self, node, queries: np.ndarray, who: np.ndarray, collector: Collector, relax: float) -> None:
        if not len(who):
            return
        if isinstance(node, np.ndarray):
            collector.offer(who, node)
            return
        vantage, sides = node
        d = np.linalg.norm(queries[who] - self.points[vantage], axis=1)
        bounds = [np.maximum(0, np.maximum(lo - d, d - hi)) for lo, hi, _ in sides]
        first = bounds[0] <= bounds[1]
        for near in (0, 1):  # the likelier side first, so that the other is judged by a closer k-th distance
            for side in (near, 1 - near):
                turn = np.flatnonzero(first if near == 0 else ~first)
                turn = turn[bounds[side][turn] * relax <= collector.kth_distance(who[turn])]
                self._walk(sides[side][2], queries, who[turn], collector, relax)


class Collector:
    """The k best ids of each query so far, each with its best score in double precision, ties by smaller id."""

    def __init__(self, queries: np.ndarray, query_ids: np.ndarray, vectors: np.ndarray, ids: np.ndarray, k: int, scale: np.ndarray, most: float, floor: np.ndarray | None = None):
        self.q, self.qid, self.x, self.id, self.k, self.scale, self.most = queries, query_ids, vectors, ids, k, scale, most
        self.score = np.full((len(queries), k), -np.inf)
        self.best = np.full((len(queries), k), NO_ID)
        self.floor = np.full(len(queries), -np.inf) if floor is None else floor  # k ids with this score are known elsewhere
        self.repeated = len(np.unique(ids)) < len(ids)
        self.looked = np.zeros(len(queries), np.int64)

    def offer(self, who: np.ndarray, rows: np.ndarray) -> None:
        self.looked[who] += len(rows)
        rough = self.q[who] @ self.x[rows].T
        room = 1e-9 * (1 + np.abs(rough).max(initial=0))
        floor = np.maximum(self.score[who, -1], self.floor[who])
        if len(rows) > self.k and not self.repeated:  # more than k and the query itself can't get in, but for ties
            floor = np.maximum(floor, np.partition(rough, -self.k - 1, axis=1)[:, -self.k - 1])
        a, b = np.nonzero(rough >= (floor - room)[:, None])
        own = self.qid[who[a]] == self.id[rows[b]]
        a, b = a[~own], b[~own]
        if not len(a):
            return
        exact = np.einsum("ij,ij->i", self.q[who[a]], self.x[rows[b]])
        some = np.unique(a)
        a = np.concatenate((np.repeat(some, self.k), a))
        score = np.concatenate((self.score[who[some]].reshape(-1), exact))
        ids = np.concatenate((self.best[who[some]].reshape(-1), self.id[rows[b]]))
        if self.repeated:  # one id counts once, with its best score; empty places stay
            order = np.lexsort((-score, ids, a))
            a, score, ids = a[order], score[order], ids[order]
            again = np.concatenate(([False], (a[1:] == a[:-1]) & (ids[1:] == ids[:-1]) & (ids[1:] != NO_ID)))
            a, score, ids = a[~again], score[~again], ids[~again]
        order = np.lexsort((ids, -score, a))
        a = a[order]
        start = np.flatnonzero(np.concatenate(([True], a[1:] != a[:-1])))
        top = order[(start[:, None] + np.arange(self.k)[None, :]).reshape(-1)]
        self.score[who[some]] = score[top].reshape(-1, self.k)
        self.best[who[some]] = ids[top].reshape(-1, self.k)

    def kth_distance(self, who: np.ndarray) -> np.ndarray:
        """Distance in the space with the additional coordinate; infinite while fewer than k are known."""
        return distance_of(np.maximum(self.score[who, -1], self.floor[who]), self.scale[who], self.most)


def distance_of(score: np.ndarray, scale: np.ndarray, most: float) -> np.ndarray:
    return np.sqrt(np.maximum(0, 2 * most**2 - 2 * score * scale)) + 1e-9 * most


def lift(vectors: np.ndarray, most: float) -> np.ndarray:
    rest = np.sqrt(np.maximum(0, most**2 - np.einsum("ij,ij->i", vectors, vectors)))
    return np.concatenate((vectors, rest[:, None]), axis=1)


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)


def _lifted_queries(q: np.ndarray, most: float) -> tuple[np.ndarray, np.ndarray]:
    scale = most / np.sqrt(np.einsum("ij,ij->i", q, q))
    return np.concatenate((q * scale[:, None], np.zeros((len(q), 1))), axis=1), scale


def _distances(points: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    square = (points**2).sum(axis=1)[:, None] + (pivots**2).sum(axis=1)[None, :] - 2 * points @ pivots.T
    return np.sqrt(np.maximum(square, 0))


def usable(embeddings: DataFrame) -> DataFrame:
    """vec_id and double vectors, without those that take no part: null, empty, zero, or with null or non-finite numbers."""
    v = F.col("embedding").cast("array<double>")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).filter(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & finite & F.exists("v", lambda x: x != 0))


def _by_length(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.RecordBatch]]:
    """Batches of vectors of one length each."""
    for batch in batches:
        length = batch.column("dim").to_numpy()
        for dim in np.unique(length):
            yield int(dim), batch.filter(pa.array(length == dim))


def deal(vectors: DataFrame, most: dict[int, float], pivots: dict[int, np.ndarray], every: int) -> DataFrame:
    """``vectors(vec_id, v, dim)`` with pivot, its distance, and for queries the pivot of the query's own point."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for dim, batch in _by_length(batches):
            x, p = _matrix(batch.column("v")), pivots[dim]
            d = _distances(lift(x, most[dim]), p)
            near = d.argmin(axis=1)
            asks = np.flatnonzero(batch.column("vec_id").to_numpy() % every == 0)
            home = np.full(len(x), -1)
            if len(asks):
                home[asks] = _distances(_lifted_queries(x[asks], most[dim])[0], p).argmin(axis=1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(near, pa.int32()), pa.array(d[np.arange(len(x)), near]), pa.array(home, pa.int32())], names=["vec_id", "v", "dim", "pivot", "away", "home"])

    return vectors.mapInArrow(run, "vec_id long, v array<double>, dim int, pivot int, away double, home int")


def build_trees(dealt: DataFrame, most: dict[int, float]) -> DataFrame:
    """(dim, shard, tree) of ``dealt(dim, shard, vec_id, v)``: ids, vectors and tree of a shard as one value."""

    def run(key: tuple, table: pa.Table) -> pa.Table:
        dim = key[0].as_py()
        table = table.sort_by("vec_id")
        x, ids = _matrix(table["v"].combine_chunks()), table["vec_id"].to_numpy()
        tree = VantageTree(lift(x, most[dim]))
        return pa.table({"dim": pa.array([dim], pa.int32()), "shard": [key[1].as_py()], "tree": pa.array([pickle.dumps((ids, x, tree.root), protocol=5)], pa.binary())})

    return dealt.select("dim", "shard", "vec_id", "v").groupBy("dim", "shard").applyInArrow(run, "dim int, shard string, tree binary")


FOUND = "query_id long, vec_id long, score double, looked long"


def _search_pairs(pairs: DataFrame, trees: DataFrame, tasks: int, most: dict[int, float], k: int, relax: float) -> DataFrame:
    """Searches ``pairs(dim, shard, ids, vectors, floors)``, blocks of queries, in the trees, which move once to their tasks.

    Rows are found vectors; ``looked``, the vectors whose scores were computed, stands on one row of a query and shard.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, tree, ids, x = None, None, None, None
        for batch in batches:
            for r in range(batch.num_rows):
                dim, shard = batch.column("dim")[r].as_py(), batch.column("shard")[r].as_py()
                if at != (dim, shard):
                    at, tree = (dim, shard), VantageTree.__new__(VantageTree)
                    ids, x, tree.root = pickle.loads(batch.column("tree")[r].as_buffer())
                    tree.points = lift(x, most[dim])
                qid = batch.column("ids")[r].values.to_numpy()
                q = batch.column("vectors")[r].values.to_numpy().reshape(len(qid), dim)
                lifted, scale = _lifted_queries(q, most[dim])
                got = Collector(q, qid, x, ids, k, scale, most[dim], batch.column("floors")[r].values.to_numpy())
                tree.search(lifted, got, relax)
                real = np.isfinite(got.score)
                n = real.sum()
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.concatenate((np.repeat(qid, k)[real.reshape(-1)], qid))), pa.array(np.concatenate((got.best[real], np.zeros(len(qid), np.int64))), mask=np.arange(n + len(qid)) >= n), pa.array(np.concatenate((got.score[real], np.zeros(len(qid))))), pa.array(np.concatenate((np.zeros(n, np.int64), got.looked)))],
                    names=["query_id", "vec_id", "score", "looked"],
                )

    met = pairs.repartition(tasks, "dim", "shard").join(trees.repartition(tasks, "dim", "shard"), ["dim", "shard"])
    return materialize(met.select("dim", "shard", "tree", "ids", "vectors", "floors").mapInArrow(run, FOUND), "found", batch_rows=4)


def _other_shards(homes: DataFrame, shards: dict[int, list], most: dict[int, float], pivots: dict[int, np.ndarray], relax: float) -> DataFrame:
    """``homes(dim, block, shard, ids, vectors, floors)``, searched at home, to the pairs with shards that may hold more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                dim, block, own = (batch.column(c)[r].as_py() for c in ("dim", "block", "shard"))
                ids, floors = (batch.column(c)[r].values.to_numpy() for c in ("ids", "floors"))
                q = batch.column("vectors")[r].values.to_numpy().reshape(len(ids), dim)
                lifted, scale = _lifted_queries(q, most[dim])
                reach, d = distance_of(floors, scale, most[dim]), _distances(lifted, pivots[dim])
                for shard, pivot, lo, hi in shards[dim]:
                    bound = np.maximum(0, np.maximum(lo - d[:, pivot], d[:, pivot] - hi)) - 1e-6 * most[dim]
                    turn = np.flatnonzero(bound * relax <= reach)
                    if shard != own and len(turn):
                        yield pa.RecordBatch.from_arrays(
                            [pa.array([dim], pa.int32()), pa.array([block]), pa.array([shard]), pa.array([ids[turn]], pa.list_(pa.int64())), pa.array([q[turn].reshape(-1)], pa.list_(pa.float64())), pa.array([floors[turn]], pa.list_(pa.float64()))],
                            names=["dim", "block", "shard", "ids", "vectors", "floors"],
                        )

    return homes.select("dim", "block", "shard", "ids", "vectors", "floors").mapInArrow(run, "dim int, block long, shard string, ids array<long>, vectors array<double>, floors array<double>")


def _blocks(queries: DataFrame) -> DataFrame:
    """``queries(dim, block, shard, vec_id, v, floor)`` in one row for each block."""
    rows = F.sort_array(F.collect_list(F.struct("vec_id", "v", "floor")))
    part = lambda c: F.transform("rows", lambda r: r[c])
    return queries.groupBy("dim", "block", "shard").agg(rows.alias("rows")).select("dim", "block", "shard", part("vec_id").alias("ids"), F.flatten(part("v")).alias("vectors"), part("floor").alias("floors"))


def nearest(embeddings: DataFrame, *, every: int = 20, k: int = 20, relax: float = 1.2, shard_rows: int = SHARD_ROWS, report: dict | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: for each usable vector whose id is divisible by ``every`` its k nearest others.

    ``embeddings(vec_id, embedding)``; nearness is the inner product, among vectors of the query's own length. With
    fewer than k candidates all are returned. Rows that repeat a vec_id aren't candidates of their own id's query; among
    one query's results a repeated id stands once, with its best score. Queries that repeat an id are one query whose
    nearness is the largest of theirs. ``report`` gets how many (query, vector) scores were computed and how many there are.
    """
    vectors = materialize(usable(embeddings).withColumn("dim", F.size("v")), "vectors")
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))
    # one row for each length of vectors, with a bounded number of pivots by hash
    sizes = vectors.groupBy("dim").agg(F.count("*").alias("n"), F.count(F.when(F.col("vec_id") % every == 0, 1)).alias("q"), F.max(norm).alias("most")).collect()
    most = {r["dim"]: r["most"] for r in sizes}
    if not sizes:
        return embeddings.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    pivots = {}
    for r in sizes:
        wanted = min(MAX_PIVOTS, -(-r["n"] // shard_rows))
        some = vectors.filter(F.col("dim") == r["dim"]).orderBy(F.xxhash64("vec_id", F.lit("pivot")), "vec_id", "v").limit(wanted).collect()
        pivots[r["dim"]] = lift(np.array([x["v"] for x in some]), r["most"])
    dealt = deal(vectors, most, pivots, every)
    dealt = materialize(dealt, "dealt")
    cells = {(r["dim"], r["pivot"]): -(-r["n"] // shard_rows) for r in dealt.groupBy("dim", "pivot").agg(F.count("*").alias("n")).collect()}  # a row for each pivot
    splits = F.create_map(*[x for (d, p), s in cells.items() for x in (F.lit(f"{d}:{p}"), F.lit(s))])
    cell = lambda p: F.concat_ws(":", "dim", p)
    shard_of = lambda p: F.concat_ws(":", cell(p), F.pmod(F.xxhash64("vec_id"), F.coalesce(F.element_at(splits, cell(p)), F.lit(1))))
    dealt = dealt.withColumn("shard", shard_of("pivot"))
    trees = materialize(build_trees(dealt, most), "trees")
    # shards: of about ``shard_rows`` vectors each, so their number and this table are a small share of the data
    shards: dict[int, list] = {}
    for r in dealt.groupBy("dim", "shard", "pivot").agg(F.min("away").alias("lo"), F.max("away").alias("hi")).collect():
        shards.setdefault(r["dim"], []).append((r["shard"], r["pivot"], r["lo"], r["hi"]))
    tasks = max(embeddings.sparkSession.sparkContext.defaultParallelism, sum(map(len, shards.values())))
    # a pivot that is no vector's nearest has no shard; its queries start anywhere
    anywhere = F.create_map(*[x for d, s in shards.items() for x in (F.lit(d), F.lit(min(s)[0]))])
    known = F.array(*[F.lit(s[0]) for some in shards.values() for s in some])
    asked = dealt.filter(F.col("home") >= 0).withColumn("at", shard_of("home"))
    asked = asked.withColumn("at", F.when(F.array_contains(known, F.col("at")), F.col("at")).otherwise(F.element_at(anywhere, F.col("dim"))))
    many = {r["at"]: -(-r["n"] // QUERY_ROWS) for r in asked.groupBy("at").agg(F.count("*").alias("n")).collect()}
    if not many:
        return embeddings.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    of = F.element_at(F.create_map(*[x for kv in many.items() for x in map(F.lit, kv)]), F.col("at"))
    asked = asked.select("dim", F.pmod(F.xxhash64("vec_id", F.lit("block")), of).alias("block"), F.col("at").alias("shard"), "vec_id", "v")
    first = _search_pairs(_blocks(asked.withColumn("floor", F.lit(float("-inf")))), trees, tasks, most, k, relax)
    kth = first.filter("vec_id is not null").groupBy("query_id").agg(F.sort_array(F.collect_list("score"), asc=False).alias("s")).select(F.col("query_id").alias("vec_id"), F.get("s", F.lit(k - 1)).alias("floor"))
    # of queries that repeat an id each finds its own k, and only the union is one query's: they start from nothing
    once = asked.groupBy("vec_id").agg(F.count("*").alias("times")).filter("times = 1").select("vec_id")
    ready = asked.join(kth.join(once, "vec_id", "left_semi"), "vec_id", "left").withColumn("floor", F.coalesce("floor", F.lit(float("-inf"))))
    second = _search_pairs(materialize(_other_shards(_blocks(ready), shards, most, pivots, relax), "pairs", batch_rows=16), trees, tasks, most, k, relax)
    found = first.unionByName(second)
    if report is not None:
        report["looked"] = found.agg(F.sum("looked")).first()[0] or 0
        report["pairs"] = sum(r["n"] * r["q"] for r in sizes)
    best = found.filter("vec_id is not null").groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
