"""Label relaxation to a fixpoint, the engine's one iterative kernel, in two forms with equal results.

A label is ``(d, t)``, compared in that order: the distance, then a tie value that is smaller where the label is
better (the owner's id, or a negated path maximum). State rows are keyed by ``(k, vid)``: ``k`` tells apart runs that
go on side by side, such as one for each candidate road. A proposal is kept if it is smaller than what is known for its key
and, with ``caps``, smaller than the vertex's base label, so that a run only ever holds the vertices it changes.

``waves``: one round of joins and minima a hop, all in DataFrame operations; for networks of low diameter. The arcs are written once. A hop whose
frontier is small, which is counted, is broadcast to them, so that they are scanned and never move; its improvements are written as a
delta, and deltas are folded into the labels when they have grown to a share of them.
``blocks``: vertices are grouped into blocks; in each superstep a block settles its own part with a heap and hands
on only the proposals that leave it. Supersteps count block hops, not vertex hops, and a task holds one block of at most ``block_arcs`` arcs: given blocks that
hold more are divided, and vertices without a block get one by hash. A
network whose arcs fit into one block, which is checked by counting, settles in one superstep; runs that do not meet are dealt over lanes, as many as the cluster has cores.

Arcs into pinned vertices are left out, so that a facility forwards no label but its own seed.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cache, reduce
from heapq import heapify, heappop, heappush

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from catchment.plans.scratch import Scratch

STATE = "block long, k long, vid long, d long, t long, fresh boolean"
#: Arcs that one block holds at most when the network itself has no blocks.
BLOCK_ARCS = 1_000_000


@dataclass(frozen=True)
class Graph:
    """What the kernels need of a network. ``arcs: src, dst, w, saving``; ``pinned: vid``; ``blocks: vid, block`` or None; ``caps: vid, d, t`` or None."""

    arcs: DataFrame
    pinned: DataFrame | None
    scratch: Scratch
    blocks: DataFrame | None = None
    caps: DataFrame | None = None
    #: ``k, src, dst, w``: arcs that have another weight in run ``k``.
    overlay: DataFrame | None = None
    #: How many arcs there are at most, if that was counted.
    n_arcs: int | None = None

    def open_arcs(self, arcs: DataFrame) -> DataFrame:
        """The arcs that do not lead into a pinned vertex."""
        return arcs if self.pinned is None else arcs.join(self.pinned.select(F.col("vid").alias("dst")), "dst", "left_anti")


@cache
def _keys(n: int) -> tuple[int, ...]:
    from pyspark.sql import SparkSession

    spread = SparkSession.getActiveSession().range(64 * n).select("id", F.pmod(F.hash("id"), F.lit(n)).alias("p"))
    first = {r["p"]: r["id"] for r in spread.orderBy(F.desc("id")).collect()}
    return tuple(first[p] for p in sorted(first))


def lane_keys(n: int) -> list[int]:
    """Keys that hash partitioning sends to ``n`` partitions, one to each: every lane is a task of its own."""
    return list(_keys(n))


def next_tie(mode: str, tie: int, saving: int) -> int:
    """The tie value behind an arc: the owner stays; a path maximum takes in the arc's saving."""
    return tie if mode == "owner" else min(tie, -saving)


def settle(graph: Graph, seeds: DataFrame, *, mode: str = "owner", kernel: str = "auto", lanes: int | None = 1, block_arcs: int = BLOCK_ARCS, max_rounds: int = 100_000) -> DataFrame:
    """Fixpoint of the seeds ``k, vid, d, t`` as ``k, vid, d, t``; vertices that no seed reaches have no row."""
    n_blocks = 2
    if kernel != "waves":
        n_blocks = -(-(graph.n_arcs if graph.n_arcs is not None else graph.arcs.count()) // block_arcs) or 1
    if kernel == "auto":
        kernel = "blocks" if n_blocks == 1 or graph.blocks is not None else "waves"
    if kernel == "waves":
        return _waves(graph, seeds, mode, max_rounds)
    return _blocks(graph, seeds, mode, n_blocks, lanes or seeds.sparkSession.sparkContext.defaultParallelism, block_arcs, max_rounds)


#: Rows of a frontier that may be broadcast; how many deltas, and what share of the labels in them, are folded in.
FRONTIER_ROWS, DELTAS, FOLDED = 100_000, 12, 0.5


def hop(front: DataFrame, arcs: DataFrame, small: bool, tie: Column) -> DataFrame:
    """Proposals ``k, vid, d, t`` of a frontier ``k, src, d, t`` over its arcs."""
    front = F.broadcast(front) if small else front
    return arcs.join(front, "src").select("k", F.col("dst").alias("vid"), (F.col("d") + F.col("w")).alias("d"), tie.alias("t"))


def _waves(graph: Graph, seeds: DataFrame, mode: str, max_rounds: int) -> DataFrame:
    write = graph.scratch.table
    arcs = write(graph.open_arcs(graph.arcs).select("src", "dst", "w", "saving"))
    overlay = None if graph.overlay is None else write(graph.open_arcs(graph.overlay).withColumn("saving", F.lit(-1).cast("long")))
    tie = F.col("t") if mode == "owner" else F.least("t", -F.col("saving"))
    caps = None if graph.caps is None else graph.caps.select("vid", F.struct("d", "t").alias("cap"))

    def least(rows: DataFrame) -> DataFrame:
        found = rows.groupBy("k", "vid").agg(F.min(F.struct("d", "t")).alias("m"))
        if caps is not None:
            found = found.join(caps, "vid", "left").where("cap is null or m < cap")
        return found.select("k", "vid", "m")

    known = write(least(seeds).select("k", "vid", "m.d", "m.t"))
    n_known = n_fresh = known.count()
    deltas, n_deltas, fresh = [], 0, known
    for _ in range(max_rounds):
        if not n_fresh:
            return known.unionByName(reduce(DataFrame.unionByName, deltas)).groupBy("k", "vid").agg(F.min(F.struct("d", "t")).alias("m")).select("k", "vid", "m.d", "m.t") if deltas else known
        small = n_fresh <= FRONTIER_ROWS
        front = fresh.withColumnRenamed("vid", "src")
        sent = hop(front, arcs, small, tie)
        if overlay is not None:
            own = overlay.join(F.broadcast(front) if small else front, ["k", "src"])
            sent = sent.union(own.select("k", F.col("dst").alias("vid"), (F.col("d") + F.col("w")).alias("d"), tie.alias("t")))
        got = least(sent)
        held = reduce(DataFrame.unionByName, deltas, known)
        if small:  # only labels that a proposal meets are looked at
            met = held.join(F.broadcast(got.select("k", "vid")), ["k", "vid"], "left_semi")
        else:
            met = held
        old = met.groupBy("k", "vid").agg(F.min(F.struct("d", "t")).alias("o"))
        better = got.join(old, ["k", "vid"], "left").where("o is null or m < o")
        fresh = write(better.select("k", "vid", "m.d", "m.t"))
        n_fresh = fresh.count()
        if n_fresh:
            deltas, n_deltas = [*deltas, fresh], n_deltas + n_fresh
        if len(deltas) >= DELTAS or n_deltas > FOLDED * n_known:
            folded = reduce(DataFrame.unionByName, deltas, known).groupBy("k", "vid").agg(F.min(F.struct("d", "t")).alias("m"))
            known = write(folded.select("k", "vid", "m.d", "m.t"))
            deltas, n_deltas, n_known = [], 0, known.count()
    raise RuntimeError(f"not settled in {max_rounds} waves")


def _kernel(mode: str, whole: bool) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Settles the state of one block; with ``whole`` the block is the whole network."""

    def run(graph: pa.Table, state: pa.Table) -> pa.Table:
        near: dict[int, list[tuple[int, int, int, int]]] = {}
        own_near: dict[tuple[int, int], list[tuple[int, int, int, int]]] = {}
        cap: dict[int, tuple[int, int]] = {}
        for kind, k, a, b, c, d, e in zip(*(graph.column(n).to_pylist() for n in ("kind", "k", "a", "b", "c", "d", "e")), strict=True):
            if kind == 0:
                near.setdefault(a, []).append((b, c, d, e))
            elif kind == 1:
                cap[a] = (b, c)
            else:
                own_near.setdefault((k, a), []).append((b, c, d, -1))
        known: dict[tuple[int, int], tuple[int, int]] = {}
        out: dict[tuple[int, int, int], tuple[int, int]] = {}
        heap: list[tuple[int, int, int, int]] = []
        block = state.column("block")[0].as_py() if state.num_rows else 0
        for k, vid, d, t, fresh in zip(*(state.column(n).to_pylist() for n in ("k", "vid", "d", "t", "fresh")), strict=True):
            if fresh:
                heap.append((d, t, k, vid))
            elif (k, vid) not in known or (d, t) < known[k, vid]:
                known[k, vid] = d, t
        heapify(heap)
        while heap:
            d, t, k, vid = heappop(heap)
            if (d, t) >= known.get((k, vid), (d, t + 1)) or vid in cap and (d, t) >= cap[vid]:
                continue
            known[k, vid] = d, t
            for dst, w, home, saving in (*near.get(vid, ()), *own_near.get((k, vid), ())):
                label = d + w, next_tie(mode, t, saving)
                if home != block and not whole:
                    if (home, k, dst) not in out or label < out[home, k, dst]:
                        out[home, k, dst] = label
                elif (k, dst) not in known or label < known[k, dst]:
                    heappush(heap, (*label, k, dst))
        rows = [(block, k, v, d, t, False) for (k, v), (d, t) in known.items()]
        rows += [(home, k, v, d, t, True) for (home, k, v), (d, t) in out.items()]
        columns = list(zip(*rows, strict=True)) or [[]] * 6
        kinds = [pa.int64()] * 5 + [pa.bool_()]
        return pa.table({n: pa.array(c, kind) for n, c, kind in zip(("block", "k", "vid", "d", "t", "fresh"), columns, kinds, strict=True)})

    return run


def bounded_blocks(graph: Graph, block_arcs: int) -> DataFrame:
    """``vid, block`` of every vertex with an arc: the given block, divided by hash where it holds more than ``block_arcs`` arcs; a block by hash where none is given."""
    degree = graph.arcs.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("n"))
    placed = degree.join(graph.blocks.select("vid", "block"), "vid", "left")
    sizes = placed.groupBy("block").agg(F.sum("n").alias("n")).select(F.col("block").alias("b"), F.ceil(F.col("n") / block_arcs).alias("parts"))
    named = placed.join(sizes, F.col("block").eqNullSafe(F.col("b")))
    part = F.pmod(F.xxhash64("vid"), F.col("parts"))
    return graph.scratch.table(named.select("vid", F.xxhash64(F.col("block").isNull(), F.coalesce("block", F.lit(0)), part).alias("block")))


def _blocks(graph: Graph, seeds: DataFrame, mode: str, n_blocks: int, lanes: int, block_arcs: int, max_rounds: int) -> DataFrame:
    zero, one = F.lit(0).cast("long"), n_blocks == 1
    blocks = None if one or graph.blocks is None else bounded_blocks(graph, block_arcs)

    def placed(df: DataFrame, column: str, name: str) -> DataFrame:
        if one:
            return df.withColumn(name, zero)
        by_hash = F.pmod(F.xxhash64(column), F.lit(n_blocks))
        if blocks is None:
            return df.withColumn(name, by_hash)
        # a vertex without any arc has no neighbours to be with
        return df.join(blocks.select(F.col("vid").alias(column), F.col("block").alias(name)), column, "left").withColumn(name, F.coalesce(name, by_hash))

    def part(df: DataFrame, kind: int, **columns: str) -> DataFrame:
        return df.select("block", F.lit(kind).alias("kind"), *[(F.col(columns[n]) if n in columns else zero).cast("long").alias(n) for n in "kabcde"])

    held = part(placed(placed(graph.open_arcs(graph.arcs), "src", "block"), "dst", "home"), 0, a="src", b="dst", c="w", d="home", e="saving")
    if graph.caps is not None:
        held = held.union(part(placed(graph.caps, "vid", "block"), 1, a="vid", b="d", c="t"))
    if graph.overlay is not None:
        held = held.union(part(placed(placed(graph.open_arcs(graph.overlay), "src", "block"), "dst", "home"), 2, k="k", a="src", b="dst", c="w", d="home"))
    state = placed(seeds.select("k", "vid", "d", "t"), "vid", "block").select("block", "k", "vid", "d", "t", F.lit(True).alias("fresh"))
    if one and lanes > 1:  # runs do not meet: each lane settles its own with a copy of the one block
        keys = F.array(*[F.lit(k).cast("long") for k in lane_keys(lanes)])
        held = held.withColumn("block", F.explode(keys)).repartition(lanes, "block")
        state = state.withColumn("block", F.element_at(keys, (F.pmod(F.xxhash64("k"), F.size(keys)) + 1).cast("int"))).repartition(lanes, "block")
    if not one:
        held = graph.scratch.table(held)
    for _ in range(max_rounds):
        state = graph.scratch.table(held.groupBy("block").cogroup(state.groupBy("block")).applyInArrow(_kernel(mode, one), STATE))
        if one or not state.where("fresh").limit(1).count():
            return state.select("k", "vid", "d", "t")
    raise RuntimeError(f"not settled in {max_rounds} supersteps")
