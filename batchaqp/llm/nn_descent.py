"""Approximate nearest neighbours: neighbour graphs by NN-descent, greedy search on them.

The vectors are dealt by their hash to shards of about ``shard`` rows, so equal vectors meet; each shard is a task that holds its own
vectors only. There, equal vectors are one class, so copies cost nothing and can't crowd a list. A shard's graph starts from the leaves of
random-projection trees over all its classes. A round compares each class with the neighbours of the classes it is listed with, in either
direction, as far as one of the two links is new; rounds go on until less than ``still`` of all list entries change in one. Every query then
walks the graph of every shard: it starts at its own class and the nearest of ``starts`` others, the best classes found so far that weren't
expanded yet give their neighbours, until the best ``width`` have all been expanded. What a shard finds is measured on the original vectors,
and the k nearest of all shards are the answer. A vector moves twice (once by its hash and once to its shard), a query once to each shard.

Defined cases: null vectors, vectors with a null or non-finite component, zero vectors, vectors of another length than the longest and rows
with a null vec_id take no part; of repeated vec_ids the same vector counts once; ties go to the smaller vec_id; where there are fewer
than k candidates all are returned; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, FloatType

NEIGHBOURS, BACK, TREES, LEAF, SHARD, WIDTH, STARTS, STILL = 32, 8, 4, 256, 1 << 17, 256, 4096, 0.02
#: Rows of one numpy step: nodes of a round, queries of a walk; nodes that a query expands at once.
BLOCK, QUERIES, STEP = 512, 128, 16


def _nearest(ids: np.ndarray, d: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k nearest of each row, nearest first; equal distances by id."""
    if d.shape[1] > k:
        near = np.argpartition(d, k - 1, axis=1)[:, :k]
        ids, d = np.take_along_axis(ids, near, 1), np.take_along_axis(d, near, 1)
    order = np.lexsort((ids, d))
    return np.take_along_axis(ids, order, 1), np.take_along_axis(d, order, 1)


def _once(rows: np.ndarray) -> np.ndarray:
    """Where a value differs from the one before it; rows are sorted."""
    fresh = np.ones(rows.shape, bool)
    np.not_equal(rows[:, 1:], rows[:, :-1], out=fresh[:, 1:])
    return fresh


class Graph:
    """Neighbour lists of the points of a shard, in single precision; ids are row numbers."""

    def __init__(self, points: np.ndarray, neighbours: int = NEIGHBOURS, back: int = BACK, trees: int = TREES, leaf: int = LEAF, still: float = STILL):
        self.x, self.k, self.back = points, min(neighbours, len(points) - 1), back
        self.square, self.random = (points * points).sum(1), np.random.default_rng(0)
        n = len(points)
        self.ids, self.d = np.repeat(np.arange(n, dtype=np.int32)[:, None], self.k, 1), np.full((n, self.k), np.inf, np.float32)
        if self.k:
            for _ in range(trees if n > leaf else 1):
                self._plant(leaf)
            self.fresh = np.isfinite(self.d)
            while self._round() > still * self.ids.size:
                pass
        self.links = np.concatenate([self.ids, self._backward(self.k)[0]], 1) if self.k else np.zeros((n, 1), np.int32)

    def _plant(self, leaf: int) -> None:
        """Lists the nearest of each leaf of a tree: halves by hyperplanes between two random points."""
        todo = [np.arange(len(self.x))]
        while todo:
            at = todo.pop()
            if len(at) > leaf:
                a, b = self.random.choice(len(at), 2, replace=False)
                order = np.argpartition(self.x[at] @ (self.x[at[a]] - self.x[at[b]]), len(at) // 2)
                todo += [at[order[: len(at) // 2]], at[order[len(at) // 2 :]]]
                continue
            y = self.x[at]
            d = self.square[at][:, None] + self.square[at][None, :] - 2 * (y @ y.T)
            np.fill_diagonal(d, np.inf)
            k = min(self.k, len(at) - 1)
            near = np.argpartition(d, k - 1, axis=1)[:, :k] if k else np.zeros((len(at), 0), int)
            ids = np.concatenate([self.ids[at], at[near].astype(np.int32)], 1)
            d = np.concatenate([self.d[at], np.take_along_axis(d, near, 1)], 1)
            order = np.lexsort((d, ids))
            ids, d = np.take_along_axis(ids, order, 1), np.take_along_axis(d, order, 1)
            d[~_once(ids)] = np.inf
            self.ids[at], self.d[at] = _nearest(ids, d, self.k)

    def _backward(self, most: int) -> tuple[np.ndarray, np.ndarray]:
        """The nearest ``most`` that list each point (itself, where there are fewer), and which of these links are new."""
        n = len(self.x)
        u, v, d = self.ids.ravel(), np.repeat(np.arange(n, dtype=np.int32), self.k), self.d.ravel()
        order = np.lexsort((d, u))
        u, v = u[order], v[order]
        rank = np.arange(len(u)) - np.searchsorted(u, np.arange(n))[u]
        out, fresh = np.repeat(np.arange(n, dtype=np.int32)[:, None], most, 1), np.zeros((n, most), bool)
        first = rank < most
        out[u[first], rank[first]] = v[first]
        fresh[u[first], rank[first]] = self.fresh.ravel()[order[first]]
        return out, fresh

    def _round(self) -> int:
        """One round; how many entries changed. None counts once no distance falls by more than rounding, so changes end."""
        back, back_fresh = self._backward(self.back)
        ids, d, fresh = self.ids.copy(), self.d.copy(), np.zeros_like(self.fresh)
        for start in range(0, len(ids), BLOCK):
            v = np.arange(start, min(len(ids), start + BLOCK), dtype=np.int32)
            through = np.concatenate([self.ids[v], back[v]], 1)
            new = np.concatenate([self.fresh[v], back_fresh[v]], 1)
            near = np.where(new[:, :, None] | self.fresh[through], self.ids[through], v[:, None, None])
            near = np.concatenate([near.reshape(len(v), -1), through], 1)
            near.sort(axis=1)
            row, column = np.nonzero(_once(near) & (near != v[:, None]))
            met = np.full(near.shape, np.inf, np.float32)
            met[row, column] = self.measured(row, near[row, column], self.x[v], self.square[v])
            ids[v], d[v] = _nearest(near, met, self.k)
            ids[v] = np.where(np.isfinite(d[v]), ids[v], v[:, None])
            fresh[v] = ~(ids[v][:, :, None] == self.ids[v][:, None, :]).any(2) & np.isfinite(d[v])
        nearer = (d < self.d * (1 - 1e-6)).any()
        self.ids, self.d, self.fresh = ids, d, fresh
        return int(fresh.sum()) if nearer else 0

    def measured(self, row: np.ndarray, ids: np.ndarray, points: np.ndarray, square: np.ndarray) -> np.ndarray:
        """Squared distances of points[row] to ids; rows ascend."""
        x, dots = self.x[ids], np.empty(len(ids), np.float32)
        ends = np.searchsorted(row, np.arange(len(points) + 1))
        for k, (a, b) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist())):
            if b > a:
                np.dot(x[a:b], points[k], out=dots[a:b])
        return np.maximum(self.square[ids] + square[row] - 2 * dots, 0)

    def walk(self, points: np.ndarray, own: np.ndarray, width: int, starts: int) -> np.ndarray:
        """Ids of the ``width`` nearest found for each point; ``own``: the class it is, or -1.

        Ends when all of them are expanded: a class that leaves a list can't come back, so none is expanded twice.
        """
        n, m = len(self.x), len(points)
        width, square = min(width, n), (points * points).sum(1)
        given = np.sort(np.random.default_rng(1).choice(n, min(starts, n), replace=False)).astype(np.int32)
        d = square[:, None] + self.square[given][None, :] - 2 * (points @ self.x[given].T)
        ids, d = _nearest(np.repeat(given[None, :], m, 0), d, min(width, len(given)))
        ids, d = np.pad(ids, ((0, 0), (0, width - ids.shape[1]))), np.pad(d, ((0, 0), (0, width - d.shape[1])), constant_values=np.inf)
        here = (own >= 0) & ~(ids == own[:, None]).any(1)
        ids[here, -1], d[here, -1] = own[here], 0
        done, seen, live = np.zeros(ids.shape, bool), np.zeros((m, n), bool), np.arange(m)
        row, column = np.nonzero(np.isfinite(d))
        seen[row, ids[row, column]] = True
        step = min(STEP, width)
        while len(live):
            open_d = np.where(done[live], np.inf, d[live])
            at = np.argpartition(open_d, step - 1, axis=1)[:, :step]
            real = np.isfinite(np.take_along_axis(open_d, at, 1))
            nodes = np.take_along_axis(ids[live], at, 1)
            done[live[:, None], at] = True
            near = np.where(real[:, :, None], self.links[nodes], nodes[:, :, None]).reshape(len(live), -1)
            near.sort(axis=1)
            row, column = np.nonzero(_once(near) & ~seen[live[:, None], near])
            found = near[row, column]
            seen[live[row], found] = True
            met = np.full(near.shape, np.inf, np.float32)
            met[row, column] = self.measured(row, found, points[live], square[live])
            every = [np.concatenate(x, 1) for x in ((ids[live], near), (d[live], met), (done[live], np.zeros(near.shape, bool)))]
            best = np.argpartition(every[1], width - 1, axis=1)[:, :width]
            ids[live], d[live], done[live] = (np.take_along_axis(x, best, 1) for x in every)
            live = live[(~done[live] & np.isfinite(d[live])).any(1)]
        return np.where(np.isfinite(d), ids, -1)


def _numbers(column: pa.Array, width: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


class Shard:
    """The classes of a shard's rows, with a graph; rows of equal (key, key2) are one class."""

    def __init__(self, rows: pa.Table, width: int, **options: int):
        key, key2, ids = (rows.column(c).to_numpy() for c in ("key", "key2", "vec_id"))
        order = np.lexsort((ids, key2, key))
        key, key2, self.ids = key[order], key2[order], ids[order]
        self.starts = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]) | (key2[1:] != key2[:-1])])
        self.ends = np.r_[self.starts[1:], len(ids)]
        self.key, self.key2 = key[self.starts], key2[self.starts]
        self.vectors = np.concatenate([_numbers(c, width) for c in rows.column("vec").chunks])[order[self.starts]]
        self.middle = self.vectors.mean(0, dtype=np.float64)
        self.scale = float(np.abs(self.vectors - self.middle).max()) or 1.0
        self.graph = Graph(self._single(self.vectors), **options)

    def _single(self, vectors: np.ndarray) -> np.ndarray:
        return ((vectors - self.middle) / self.scale).astype(np.float32)

    def found(self, rows: pa.RecordBatch, k: int, width: int, starts: int) -> Iterator[pa.RecordBatch]:
        """(query_id, vec_id, score): the k nearest here of each query of ``rows``."""
        asked, key, key2 = (rows.column(c).to_numpy() for c in ("vec_id", "key", "key2"))
        vectors = _numbers(rows.column("vec"), self.vectors.shape[1])
        at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
        own = np.where((self.key[at] == key) & (self.key2[at] == key2), at, -1).astype(np.int32)
        for start in range(0, len(asked), QUERIES):
            part = slice(start, start + QUERIES)
            near = self.graph.walk(self._single(vectors[part]), own[part], width, starts)
            out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
            for query, vector, classes in zip(asked[part], vectors[part], near):
                classes = classes[classes >= 0]
                d = np.sqrt(((self.vectors[classes].astype(np.float64) - vector) ** 2).sum(1))
                best = np.argsort(d, kind="stable")
                # a class has k + 1 ids at most, so as many classes hold all that may be among the k nearest; at equal distances, more
                best = best[d[best] <= d[best[min(k, len(best) - 1)]]]
                sizes = self.ends[classes[best]] - self.starts[classes[best]]
                ids = self.ids[np.repeat(self.starts[classes[best]] - np.cumsum(sizes) + sizes, sizes) + np.arange(sizes.sum())]
                d = np.repeat(d[best], sizes)
                other = ids != query
                ids, d = ids[other], d[other]
                first = np.lexsort((ids, d))[:k]
                out.append((np.full(len(first), query), ids[first], d[first]))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out)], names=["query_id", "vec_id", "score"])


def search(vectors: DataFrame, queries: Column, k: int = 10, width: int = WIDTH, shard: int = SHARD, starts: int = STARTS, **options: int) -> DataFrame:
    """The k nearest of each row that ``queries`` picks: query_id, rank, vec_id, score (Euclidean distance)."""
    kind = vectors.schema["embedding"].dataType
    number = "float" if isinstance(kind, ArrayType) and isinstance(kind.elementType, FloatType) else "double"
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(f"array<{number}>").alias("vec"), F.coalesce(queries, F.lit(False)).alias("asked"))
    sound = "vec_id IS NOT NULL AND forall(vec, x -> x IS NOT NULL AND abs(x) < double('infinity')) AND exists(vec, x -> x <> 0)"
    sizes = rows.where(sound).groupBy(F.size("vec").alias("longest")).count().orderBy(F.desc("longest")).first()
    longest, count = (sizes["longest"], sizes["count"]) if sizes else (1, 0)
    shards = max(1, -(-count // shard))
    keys = {"key": F.xxhash64("vec", F.lit(1)), "key2": F.xxhash64(F.lit(2), "vec")}
    names = ["part", "query", "vec_id", "key", "key2", "vec"]
    # limited in each task before the shuffle, so a large group of copies isn't sent whole
    copies, repeated = Window.partitionBy("key", "key2").orderBy("vec_id"), Window.partitionBy("key", "key2", "vec_id").orderBy("vec_id")
    usable = rows.where(sound).where(F.size("vec") == longest).withColumns(keys)
    kept = usable.withColumn("r", F.dense_rank().over(copies)).where(F.col("r") <= k + 1).withColumn("r", F.row_number().over(repeated)).where("r = 1")
    kept = kept.withColumns({"part": F.pmod("key", F.lit(shards)).cast("int"), "query": F.lit(False)})
    asked = rows.where("asked").where(sound).where(F.size("vec") == longest).withColumns(keys).dropDuplicates(["vec_id", "key", "key2"])
    asked = asked.withColumns({"part": F.explode(F.sequence(F.lit(0), F.lit(shards - 1))), "query": F.lit(True)})
    dealt = kept.select(*names).unionByName(asked.select(*names)).repartitionById(shards, F.col("part")).sortWithinPartitions("query")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        own: Shard | None = None
        for batch in batches:
            is_query = batch.column("query").to_numpy(zero_copy_only=False)
            if not is_query.all():
                held.append(batch.filter(pa.array(~is_query)))
            if is_query.any() and held:
                own, held = Shard(pa.Table.from_batches(held), longest, **options), []
            if is_query.any() and own:
                yield from own.found(batch.filter(pa.array(is_query)), k, max(width, k + 1), starts)

    found = dealt.mapInArrow(run, "query_id long, vec_id long, score double")
    w = Window.partitionBy("query_id").orderBy("score", "vec_id")
    ranked = found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")
