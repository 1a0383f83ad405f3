"""Approximate nearest neighbours by collision-counting hashing.

The nearness is the inner product. Every vector gets one more coordinate that makes all norms equal to the
greatest norm of the table; queries get a zero there, and the order by inner product becomes the order by
distance. A shard projects its vectors on ``projections`` random lines and sorts each line. A query opens a window
around its own projection on every line and widens all windows together, by virtual rehashing: only
the newly covered stretches are counted. A vector that lies in at least ``threshold`` windows is verified with its exact
inner product. A query ends when its k-th verified neighbour is no farther than the radius its windows stand for:
a vector at that radius is then in ``threshold`` windows with probability ``sure`` at least, nearer ones more surely.
There is no cap on candidates; windows that cover a whole line verify everything.

Shards have a bounded size. The index of a shard, its vectors and sorted lines, is built once and written; afterwards only queries travel: they
stream past the shard in blocks of bounded size, each query gets k rows from each shard, and these are merged by rank, partly before the shuffle.

Defined results: vectors that are null, zero, or hold null or non-finite components take no part, nor do those
whose length is not the most common one (the least of them on a tie); a query never finds its own row, but does find other rows of its id; a repeated row is
found as often as it stands in the table; a query id that stands in several rows is searched once, with the least
of its vectors; ties go to the smaller id; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil, sqrt
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .shared import Scratch, tidied, tidied_group

#: Half a window, in radii, and the factor between two radii.
HALF_WIDTH = 1.0
WIDENING = 1.15


def threshold(projections: int, sure: float) -> int:
    """Windows that a vector at the radius lies in with probability ``sure`` (normal approximation)."""
    p = 2 * NormalDist().cdf(HALF_WIDTH) - 1
    return max(1, ceil(projections * p - NormalDist().inv_cdf(sure) * sqrt(projections * p * (1 - p))))


class Shard:
    """Sorted projections of a set of vectors: ``order`` and ``sorted``, a row a line. Positions on lines are single precision, products double."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, order: np.ndarray, at: np.ndarray, top: float, lines: np.ndarray) -> None:
        self.ids, self.vectors, self.order, self.sorted, self.top, self.lines, self.n = ids, vectors, order, at, top, lines, len(vectors)
        self.by_id = np.argsort(ids, kind="stable")

    @staticmethod
    def index(vectors: np.ndarray, top: float, lines: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        extra = np.sqrt(np.maximum(top**2 - (vectors**2).sum(axis=1), 0.0))
        at = (np.c_[vectors, extra] @ lines).astype(np.float32)
        order = np.argsort(at, axis=0, kind="stable")
        return np.ascontiguousarray(order.T).astype(np.int32), np.ascontiguousarray(np.take_along_axis(at, order, axis=0).T)

    def own_rows(self, queries: np.ndarray, own: np.ndarray) -> np.ndarray:
        """The row that each query itself stands in, -1 where it is in another shard."""
        out, ranked = np.full(len(queries), -1), self.ids[self.by_id]
        low, high = np.searchsorted(ranked, own, "left").tolist(), np.searchsorted(ranked, own, "right").tolist()
        for q, (a, b) in enumerate(zip(low, high, strict=True)):
            out[q] = next((i for i in self.by_id[a:b].tolist() if np.array_equal(self.vectors[i], queries[q])), -1)
        return out

    def nearest(self, queries: np.ndarray, own: np.ndarray, k: int, sure: float) -> list[tuple[np.ndarray, np.ndarray]]:
        """Rows and inner products of the ``k`` nearest found of each query but its own row."""
        ids, mine = self.ids, self.own_rows(queries, own)
        need, m = threshold(self.lines.shape[1], sure), self.lines.shape[1]
        at, squares = queries @ self.lines[:-1], (queries**2).sum(axis=1)
        probe = self.vectors[np.linspace(0, self.n - 1, min(self.n, 64)).astype(int)]
        near = np.sqrt(np.maximum(self.top**2 + squares - 2 * (queries @ probe.T).max(axis=1), 0.0))
        radius = np.maximum(near * 0.8, 1e-6 * max(1.0, self.top))
        middle = np.stack([np.searchsorted(self.sorted[j], at[:, j].astype(np.float32)) for j in range(m)])
        low, high = middle.copy(), middle.copy()
        counts = np.zeros((len(queries), self.n), np.uint8 if m < 256 else np.int32)
        done: list[tuple[np.ndarray, np.ndarray] | None] = [None] * len(queries)
        best = [(np.empty(0, np.int64), np.empty(0))] * len(queries)
        open_ = np.arange(len(queries))
        while len(open_):
            half = HALF_WIDTH * radius[open_]
            new_low = np.stack([np.searchsorted(self.sorted[j], (at[open_, j] - half).astype(np.float32), "left") for j in range(m)])
            new_high = np.stack([np.searchsorted(self.sorted[j], (at[open_, j] + half).astype(np.float32), "right") for j in range(m)])
            for c, q in enumerate(open_.tolist()):
                bounds = zip(new_low[:, c].tolist(), low[:, q].tolist(), high[:, q].tolist(), new_high[:, c].tolist(), strict=True)
                parts = [self.order[j, x:y] for j, (a, b, e, f) in enumerate(bounds) for x, y in ((a, b), (e, f)) if y > x]
                before, own_counts = counts[q] < need, counts[q]
                if parts:
                    own_counts += np.bincount(np.concatenate(parts), minlength=self.n).astype(counts.dtype)
                rows = np.flatnonzero(before & (own_counts >= need))
                rows = rows[rows != mine[q]]
                rows, score = np.r_[best[q][0], rows], np.r_[best[q][1], self.vectors[rows] @ queries[q]]
                if len(rows) > k:
                    keep = score >= np.partition(score, len(score) - k)[len(score) - k]
                    rows, score = rows[keep], score[keep]
                first = np.lexsort((ids[rows], -score))[:k]
                best[q] = rows[first], score[first]
                whole = new_low[:, c].max() == 0 and new_high[:, c].min() == self.n
                if whole or len(first) == k and self.top**2 + squares[q] - 2 * best[q][1][-1] <= radius[q] ** 2:
                    done[q] = best[q]
            low[:, open_], high[:, open_] = new_low, new_high
            open_ = np.array([q for q in open_.tolist() if done[q] is None], np.int64)
            radius[open_] *= WIDENING
        return done


def _each(n: int) -> Column:
    """A row for each of 0 to ``n - 1``."""
    return F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))


def search(table: DataFrame, is_query: Column, scratch: Scratch, *, key: str = "vec_id", vector: str = "embedding", k: int = 20, projections: int = 48, sure: float = 0.9, shard_rows: int = 8192, block_rows: int = 2048, seed: int = 1) -> DataFrame:
    """``query_id, rank, key, score``: the ``k`` nearest found of every row that ``is_query`` marks, against all other rows."""
    kind = "<f4" if table.schema[vector].dataType.elementType.simpleString() == "float" else "<f8"
    x = F.transform(table[vector], lambda v: v.cast("double"))
    rows = table.select(table[key].cast("long").alias("id"), x.alias("x"), is_query.alias("asked")).where(F.col("id").isNotNull() & F.col("x").isNotNull())
    rows = rows.where(F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("x", lambda v: v != 0))
    sizes = rows.groupBy(F.size("x").alias("d")).agg(F.count("*").alias("n"), F.max(F.aggregate("x", F.lit(0.0), lambda s, v: s + v * v)).alias("top"))
    common = sizes.orderBy(F.desc("n"), "d").first()
    d, n, top = (common["d"], common["n"], sqrt(common["top"])) if common else (0, 0, 0.0)
    shards = max(1, -(-n // shard_rows))
    rows = rows.where(F.size("x") == d)
    # equal rows are in the same shard, so that a query's own row is passed over once
    placed = rows.select(F.pmod(F.xxhash64("id", "x"), F.lit(shards)).alias("shard"), "id", "x")
    lines = np.random.default_rng(seed).normal(size=(d + 1, projections))

    def build(group: pa.Table) -> pa.Table:
        vectors = group.column("x").combine_chunks().flatten().to_numpy().reshape(group.num_rows, d)
        order, at = Shard.index(vectors, top, lines)
        blobs = [group.column("id").to_numpy().astype("<i8"), vectors.astype(kind), order.astype("<i4"), at.astype("<f4")]
        return pa.table([pa.array([group.column("shard")[0].as_py()], pa.int64()), *(pa.array([b.tobytes()], pa.binary()) for b in blobs)], names=["shard", "ids", "vectors", "order", "at"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard: Shard | None = None
        for batch in batches:
            start, first = 0, batch.column(1).to_pylist()
            while start < batch.num_rows:
                if first[start] == 0:  # an index comes before its queries
                    ids, vectors, order, at = (batch.column(c)[start].as_buffer() for c in range(4, 8))
                    vectors = np.frombuffer(vectors, kind).astype(np.float64).reshape(-1, d)
                    shard = Shard(np.frombuffer(ids, "<i8"), vectors, np.frombuffer(order, "<i4").reshape(projections, -1), np.frombuffer(at, "<f4").reshape(projections, -1), top, lines)
                    start += 1
                    continue
                end = start
                while end < batch.num_rows and first[end] == 1 and end - start < block_rows:
                    end += 1
                own = batch.column(2).slice(start, end - start).to_numpy()
                asked = batch.column(3).slice(start, end - start).flatten().to_numpy().reshape(len(own), d)
                got = shard.nearest(asked, own, k, sure) if shard else []
                if got:
                    columns = [np.repeat(own, [len(r) for r, _ in got]), shard.ids[np.concatenate([r for r, _ in got])], np.concatenate([s for _, s in got])]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["query_id", "id", "score"])
                start = end

    index = scratch.table(placed.groupBy("shard").applyInArrow(tidied_group(build), "shard long, ids binary, vectors binary, order binary, at binary"), "index")
    blank = [F.lit(None).cast("binary").alias(c) for c in ("ids", "vectors", "order", "at")]
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(shards - 1).cast("long")))
    queries = rows.where("asked").groupBy("id").agg(F.min("x").alias("x"))
    sent = queries.select(every.alias("shard"), F.lit(1).alias("kind"), "id", "x", *blank)
    held = index.select("shard", F.lit(0).alias("kind"), F.lit(0).cast("long").alias("id"), F.lit(None).cast("array<double>").alias("x"), "ids", "vectors", "order", "at")
    met = held.union(sent).repartition(4 * shards, "shard").sortWithinPartitions("shard", "kind")
    near = met.mapInArrow(tidied(run), "query_id long, id long, score double")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), F.asc("id"))
    return near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias(key), "score")
