"""Approximate nearest neighbours over balanced posting lists.

Centroids are fitted by k-means in two levels on at most ``SAMPLE`` vectors: one for
``LIST`` vectors of the table, but never more than one for ``FITTED`` of the sample, so
beyond SAMPLE / FITTED * LIST vectors lists grow with the table. Every vector goes to
the list of its nearest centroid; one that lies near a border is copied to other
lists whose centroids are almost as near, unless a list already chosen is nearer to
that centroid than the vector is. Lists longer than ``block`` are split by a hash of
the id, so equal or crowded vectors never make one long block. A vector's lists are
found by best-first search with a bounded beam in a neighbour graph held in memory. A query reads the
lists whose centroids are within a ratio of the nearest one's distance, or of a usual
such distance where its own is less; the ratio is the one at which sample queries find
their sample neighbours. It reads on in order of distance until the lists are home to
``k`` vectors besides itself, and a query that still has fewer than ``k`` rows is run
against all lists. Distances of what is read are exact, in double precision.

Vectors that are null, zero, of another length than most, or hold null or non-finite
components take no part, nor do rows with a null id. Ties go to the smaller id. All
rows are indexed; repeated ids count as one candidate at their nearest copy. An empty
table gives no rows. Only the two named columns are read, so other columns may have
any name.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window as W

from lexiflow.llm.common import Scratch, pump

SAMPLE = 48_000
LIST = 400
FITTED = 4  # sample vectors a centroid at least, on average
COPIES = 4
DEGREE, BEAM = 24, 64
STARTS, STEP, SLAB = 16, 4, 128


def usable(rows: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id, v) with double components of the rows that take part."""
    v = F.col(vec_col).cast("array<double>")
    good = rows.select(F.col(id_col).cast("long").alias("id"), v.alias("v")).filter(F.col("id").isNotNull() & F.col("v").isNotNull()).filter(F.size("v") > 0)
    good = good.filter(F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0))
    dims = good.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").limit(1).collect()
    return good.filter(F.size("v") == dims[0]["d"]) if dims else good


def squared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum((a * a).sum(1)[:, None] - 2 * (a @ b.T) + (b * b).sum(1)[None, :], 0)


def closest(x: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nearest centroid, squared distance) of each row; the matrix of a few rows at a time is held."""
    at, size = np.zeros(len(x), int), max(1, (4 << 20) // len(c))
    for a in range(0, len(x), size):
        at[a : a + size] = squared(x[a : a + size], c).argmin(1)
    return at, ((x - c[at]) ** 2).sum(1)


def kmeans(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Lloyd's algorithm from evenly spread rows; an emptied centroid moves to the row farthest from its own."""
    k = min(k, len(x))
    c = x[np.linspace(0, len(x) - 1, k).astype(int)].copy()
    for _ in range(rounds):
        at, d = closest(x, c)
        sums = np.zeros_like(c)
        np.add.at(sums, at, x)
        n = np.bincount(at, minlength=k)
        c[n > 0] = sums[n > 0] / n[n > 0, None]
        far = d.argsort()[::-1]
        for j, i in zip(np.flatnonzero(n == 0), far):
            c[j] = x[i]
    return c


def tree_means(x: np.ndarray, k: int) -> np.ndarray:
    """``k`` centroids by k-means in two levels: about the root of ``k`` groups first, each then cut by its share of the
    rows. Each row meets about twice the root of ``k`` centroids a round instead of ``k``."""
    if k <= 4 * DEGREE:
        return kmeans(x, k)
    top = kmeans(x, math.isqrt(k))
    at = closest(x, top)[0]
    sizes = np.bincount(at, minlength=len(top))
    share = np.maximum(1, np.floor(sizes * k / len(x)).astype(int))
    return np.vstack([kmeans(x[at == j], share[j]) for j in np.flatnonzero(sizes)])


class Router:
    """Centroids with a neighbour graph, and the ratio and scale that prune lists.

    ``homes`` is the number of ids at home in each list, ``enough`` the number that
    the lists of a query must have. ``met`` counts the centroids that searches compared.
    """

    def __init__(self, centroids: np.ndarray, ratio: float = 1.0, scale: float = 0.0):
        self.c, self.ratio, self.scale = centroids, ratio, scale
        self.homes, self.enough, self.met = np.zeros(len(centroids), np.int64), 0, 0
        k = len(centroids)
        self.norm = (centroids**2).sum(1)
        near, size = np.zeros((k, min(DEGREE, k)), np.int64), max(1, (4 << 20) // k)
        for a in range(0, k, size):  # a block of rows of the distance matrix at a time
            some = squared(centroids[a : a + size], centroids)
            near[a : a + size] = np.argpartition(some, near.shape[1] - 1, axis=1)[:, : near.shape[1]]
        # most edges are near ones, some go to evenly spread nodes, so that the graph hangs together
        spread = (np.arange(k)[:, None] + np.linspace(1, max(k - 1, 1), DEGREE // 4).astype(int)[None, :]) % k
        self.graph = np.hstack([near, spread])
        #: where searches start: evenly spread nodes, about twice the root of their number
        self.doors = np.unique(np.linspace(0, k - 1, min(k, 2 * math.isqrt(k) + 1)).astype(int))

    def search(self, x: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        """``_search`` for ``SLAB`` rows at a time: what is held grows with rows, edges and components."""
        parts = [self._search(x[a : a + SLAB], beam) for a in range(0, len(x), SLAB)]
        return np.vstack([p[0] for p in parts]), np.vstack([p[1] for p in parts])

    def _search(self, x: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        """The ``beam`` best centroids met by best-first search, a batch of rows at a time: (ids, squared distances).

        A search ends when the ``beam`` nearest nodes that it met have all been left along their edges.
        Ids of -1 at infinite distance fill up where fewer were met.
        """
        n, k = len(x), len(self.c)
        beam = min(beam, k)
        own = (x * x).sum(1)
        first = np.maximum(own[:, None] - 2 * (x @ self.c[self.doors].T) + self.norm[self.doors], 0)
        start = np.argsort(first, axis=1, kind="stable")[:, :STARTS]
        ids, dist = self.doors[start], np.take_along_axis(first, start, 1)
        self.met += first.size
        seen = np.zeros((n, k), bool)
        np.put_along_axis(seen, ids, True, 1)
        left = np.zeros(ids.shape, bool)  # nodes whose edges have been followed
        live = np.arange(n)
        while len(live):
            open_d = np.where(left[live], np.inf, dist[live])
            pick = np.argpartition(open_d, min(STEP, open_d.shape[1]) - 1, axis=1)[:, :STEP]
            going = np.isfinite(np.take_along_axis(open_d, pick, 1))
            some = going.any(1)
            live, pick, going = live[some], pick[some], going[some]
            if not len(live):
                break
            rows, place = np.nonzero(going)
            left[live[rows], pick[rows, place]] = True
            nodes = self.graph[ids[live[rows], pick[rows, place]]]
            pair = np.unique((live[rows][:, None] * k + nodes).ravel())
            r, j = pair // k, pair % k
            fresh = ~seen[r, j]
            r, j = r[fresh], j[fresh]
            seen[r, j] = True
            self.met += len(r)
            if not len(r):
                continue
            d = np.maximum(own[r] - 2 * np.einsum("ij,ij->i", x[r], self.c[j]) + self.norm[j], 0)
            counts = np.bincount(r, minlength=n)
            width = counts.max()
            more_i, more_d = np.full((n, width), -1), np.full((n, width), np.inf)
            spot = np.arange(len(r)) - np.repeat(np.cumsum(counts) - counts, counts)
            more_i[r, spot], more_d[r, spot] = j, d
            ids, dist = np.hstack([ids, more_i]), np.hstack([dist, more_d])
            left = np.hstack([left, np.zeros((n, width), bool)])
            if ids.shape[1] > beam:
                best = np.argpartition(dist, beam - 1, axis=1)[:, :beam]
                ids, dist, left = (np.take_along_axis(a, best, 1) for a in (ids, dist, left))
        order = np.argsort(dist, axis=1, kind="stable")
        return np.take_along_axis(ids, order, 1), np.take_along_axis(dist, order, 1)

    def lists(self, x: np.ndarray) -> list[list[int]]:
        """The lists that hold each vector: the nearest centroid's and those of close ones across a border."""
        ids, dist = self.search(x, BEAM)
        ids, dist = ids[:, :16], np.sqrt(dist[:, :16])
        n, chosen = len(x), [[int(i)] for i in ids[:, 0]]
        close = (dist <= 1.15 * dist[:, :1]) & (ids >= 0)
        for r in np.flatnonzero(close[:, 1:].any(1)) if ids.shape[1] > 1 else ():
            for i, e in zip(ids[r, 1:][close[r, 1:]], dist[r, 1:][close[r, 1:]]):
                if len(chosen[r]) == COPIES:
                    break
                if (((self.c[i] - self.c[chosen[r]]) ** 2).sum(1) > e * e).all():
                    chosen[r].append(int(i))
        return chosen

    def probes(self, x: np.ndarray) -> list[list[int]]:
        """The lists that a query reads. The beam widens until it holds a list beyond the ratio and enough ids."""
        out: list[list[int]] = [[]] * len(x)
        todo, beam, k = np.arange(len(x)), BEAM, len(self.c)
        while len(todo):
            if beam * 4 >= k:  # the beam would meet most nodes: all of them are compared
                ids = np.argsort(dist := squared(x[todo], self.c), axis=1, kind="stable")
                dist = np.take_along_axis(dist, ids, 1)
                self.met += dist.size
                whole = True
            else:
                ids, dist = self.search(x[todo], beam)
                whole = False
            reach = (np.maximum(np.sqrt(dist[:, :1]), self.scale) * self.ratio) ** 2 + 1e-12
            near = (dist <= reach).sum(1)
            held = np.cumsum(np.where(ids >= 0, self.homes[ids], 0), axis=1)
            need = np.maximum(near, (held < self.enough).sum(1) + 1)
            ready = np.ones(len(todo), bool) if whole else (need <= np.isfinite(dist).sum(1)) & (near < dist.shape[1])
            for q in np.flatnonzero(ready):
                out[todo[q]] = ids[q, : need[q]].tolist()
            todo, beam = todo[~ready], beam * 4
        return out

    def every(self, x: np.ndarray) -> list[list[int]]:
        return [np.flatnonzero(self.homes).tolist()] * len(x)


def usual(first: np.ndarray, centroids: np.ndarray) -> float:
    """Median distance to the nearest centroid of the vectors that are none themselves; where all are, between neighbouring centroids."""
    least = 1e-6 * np.sqrt((centroids**2).sum(1).mean())
    if not (first > least).any():
        near = np.concatenate([np.partition(squared(centroids[a : a + 256], centroids), min(1, len(centroids) - 1), axis=1)[:, : 2] for a in range(0, len(centroids), 256)])
        first = np.sqrt(near[:, -1])
    first = first[first > least]
    return float(np.median(first)) if len(first) else 0.0


def _fit(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [(b.column(0).to_numpy(), matrix(b.column(1))) for b in batches if b.num_rows]
        if not held:
            return
        ids, x = np.concatenate([i for i, _ in held]), np.vstack([v for _, v in held])
        x = x[np.lexsort((*x.T[::-1], ids))]  # one order, whatever order the rows came in
        router = Router(tree_means(x, max(1, min(k, len(x) // FITTED))))
        asked = x[:: max(1, len(x) // 300)]
        scale = usual(np.sqrt(closest(x, router.c)[1]), router.c)
        to_c = np.sqrt(squared(asked, router.c))
        first = np.maximum(to_c.min(1), max(scale, 1e-12))
        near = [squared(row[None, :], x)[0].argsort(kind="stable")[1:11] for row in asked]
        met = np.unique(np.concatenate(near)) if len(x) > 1 else np.zeros(0, int)
        homes = dict(zip(met.tolist(), router.lists(x[met]) if len(met) else []))
        need = [min(to_c[q, c] for c in homes[j]) / first[q] for q, js in enumerate(near) for j in js.tolist()]
        ratio = float(np.quantile(need, 0.985)) if need else 1.0
        yield pa.RecordBatch.from_arrays([pa.array([c.tolist() for c in router.c], pa.list_(pa.float64())), pa.array([max(ratio, 1.05)] * len(router.c)), pa.array([scale] * len(router.c))], names=["c", "ratio", "scale"])

    return run


def fit(good: DataFrame, total: int) -> Router | None:
    """Router from a hashed sample of at most about ``SAMPLE`` vectors, fitted in one worker task."""
    share = min(1.0, SAMPLE / max(total, 1))
    sample = good.filter(F.pmod(F.xxhash64("id"), F.lit(1_000_000)) < int(share * 1_000_000) + (share == 1.0))
    found = sample.repartition(1).mapInArrow(_fit(max(1, total // LIST)), "c array<double>, ratio double, scale double").collect()
    return Router(np.asarray([r.c for r in found]), found[0].ratio, found[0].scale) if found else None


def matrix(column: pa.Array) -> np.ndarray:
    """Vectors of one length as rows."""
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)


def _routed(rows: DataFrame, shared, how: str) -> DataFrame:
    """(list, id, v, home): each vector, as its double components' bytes, once for each of its lists, of which the first is its home."""

    def work():
        def step(batch: pa.RecordBatch):
            size = max(1, min(1024, (8 << 20) // max(len(shared.value.c), 1)))
            for a in range(0, batch.num_rows, size):
                part = batch.slice(a, size)
                x = matrix(part.column(1))
                lists = getattr(shared.value, how)(x)
                raw = pa.array([v.tobytes() for v in x], pa.binary())
                take = pa.array(np.repeat(np.arange(len(lists)), [len(s) for s in lists]))
                yield pa.RecordBatch.from_arrays([pa.array([c for s in lists for c in s], pa.int32()), part.column(0).take(take), raw.take(take), pa.array([j == 0 for s in lists for j in range(len(s))], pa.bool_())], names=["list", "id", "v", "home"])

        return step

    return pump(rows, "list int, id bigint, v binary, home boolean", work)


HELD = 20_000


class Nearest:
    """The ``k`` best of each query met so far, over many blocks; distances are exact."""

    def __init__(self, k: int):
        self.k, self.best = k, {}

    def meet(self, q_ids: list[int], q: np.ndarray, ids: np.ndarray, x: np.ndarray) -> None:
        near = squared(q, x)
        want = min(self.k + 1 + len(ids) - len(np.unique(ids)), len(ids))  # room for the query itself and for repeated ids
        for i, name in enumerate(q_ids):
            row = near[i]
            cut = np.partition(row, want - 1)[want - 1]
            pick = np.flatnonzero(row <= cut + 1e-9 * (1 + cut + (q[i] ** 2).sum()))
            pick = pick[ids[pick] != name]
            d, c = np.sqrt(((x[pick] - q[i]) ** 2).sum(1)), ids[pick]
            if (old := self.best.get(name)) is not None:
                d, c = np.concatenate([old[0], d]), np.concatenate([old[1], c])
            order = np.lexsort((c, d))
            d, c = d[order], c[order]
            first = np.sort(np.unique(c, return_index=True)[1])[: self.k]
            self.best[name] = (d[first], c[first])

    def give(self) -> pa.RecordBatch:
        held, self.best = self.best, {}
        sizes = [len(d) for d, _ in held.values()]
        cat = lambda i: np.concatenate([v[i] for v in held.values()]) if held else np.zeros(0)
        return pa.RecordBatch.from_arrays([pa.array(np.repeat(np.asarray(list(held), np.int64), sizes)), pa.array(cat(1), pa.int64()), pa.array(cat(0), pa.float64())], names=["query_id", "vec_id", "score"])


def nearest(rows: DataFrame, queries: DataFrame, k: int = 10, id_col: str = "vec_id", vec_col: str = "embedding", block: int = 1000) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``k`` nearest found of each query; both frames have id and vector."""
    spark = rows.sparkSession
    scratch = Scratch(spark, "ann")
    good = scratch.keep(usable(rows, id_col, vec_col), "vectors")
    asked = usable(queries, id_col, vec_col)
    router = fit(good, good.count())
    names = f"query_id bigint, rank int, {id_col} bigint, score double"
    if router is None:
        return spark.createDataFrame([], names)
    shared = spark.sparkContext.broadcast(router)
    posted = scratch.keep(_routed(good, shared, "lists"), "postings")
    sizes = posted.groupBy("list").agg(F.count("*").alias("n"), F.count_if("home").alias("homes")).collect()  # one row a centroid
    router.enough = k + 1  # one may be the query itself
    router.homes[[r.list for r in sizes]] = [r.homes for r in sizes]
    sized = spark.sparkContext.broadcast(router)
    parts = spark.createDataFrame([(r.list, -(-r.n // block)) for r in sizes], T.StructType([T.StructField("list", T.IntegerType()), T.StructField("parts", T.LongType())]))
    pack = F.collect_list(F.struct("id", "v")).alias("held")
    blocks = posted.join(F.broadcast(parts), "list").groupBy("list", F.pmod(F.xxhash64("id"), "parts").alias("part")).agg(pack)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = Nearest(k)
        for batch in batches:
            for asked, held in zip(batch.column(0), batch.column(1)):
                (q_ids, q), (ids, x) = ((part.values.field("id").to_numpy(zero_copy_only=False), np.frombuffer(b"".join(part.values.field("v").to_pylist())).reshape(len(part), -1)) for part in (asked, held))
                state.meet(q_ids.tolist(), q, ids, x)
            if len(state.best) > HELD:
                yield state.give()
        yield state.give()

    def ask(some: DataFrame, how: str) -> DataFrame:
        asks = _routed(some, sized, how).groupBy("list", F.pmod(F.xxhash64("id"), F.lit(64)).alias("q")).agg(pack.alias("asked"))
        pairs = asks.join(blocks, "list").select("asked", "held")
        # an id counts once, so each task's k best of a query hold the k best of all
        return pairs.mapInArrow(run, "query_id bigint, vec_id bigint, score double").groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))

    asked = asked.select("id", "v")
    found = scratch.keep(ask(asked, "probes"), "found")
    # repeated ids can leave a query short whatever its lists are home to
    full = found.groupBy("query_id").count().filter(F.col("count") >= k).select(F.col("query_id").alias("id"))
    short = scratch.keep(asked.join(full, "id", "left_anti"), "short")
    if short.limit(1).count():
        found = found.join(full, found["query_id"] == full["id"], "left_semi").unionByName(ask(short, "every"))
    rank = F.row_number().over(W.partitionBy("query_id").orderBy("score", "vec_id"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", F.col("vec_id").alias(id_col), "score")


def op10_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return nearest(rows, rows.filter("vec_id % 100 = 0"))
