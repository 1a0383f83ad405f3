"""Mixture-controlled packing by deficit round-robin over source queues.

Each source is a queue of token streams. Every window visits all queues in turn, credits each with its
share of the window and takes as many whole tokens as its credit covers; what is left of the credit, less
than one token, is carried to the next window. With a fixed order of queues the credit of a queue after
any number of slots has a closed form (the rounding of a running sum of shares), so a task can place the
tokens it holds without having seen other tasks: windows and partitions carry deficits exactly, and no
pass over the windows in order is needed.

Queues with a weight go first, by weight. When one of them runs dry, the others go on in
proportion to their weights; such a change is a new phase, and may fall inside a window. Queues without a weight follow, each with its
share of their tokens, so that all of them end together; without any weights, these are all queues. That phase needs of a queue
just its tokens and those of the queues before it, which are columns: there may be any number of sources, and none of it is on
the driver. There are the totals of the weighted queues only, as many as the caller gave weights.

Documents may be cut anywhere. All sequences are full; the tail, shorter than one window, is cut
into powers of two, so nothing is padded.

Two scans: tokenising, whose ids are written once to the shared folder, and cutting. Between them only token
sums per queue and task are shuffled.

Defined results: a null text is empty and still holds the end token; a null source is the queue of the empty
string; repeated rows are packed each; a weight must be positive; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import json
import os
import zlib
from array import array
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
from catchment import _tokenizer_assets
import pyarrow as pa
import regex
import tiktoken
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window
from tokenizers import Tokenizer

from .shared import Scratch, tidied
from .token_counts import UNUSUAL

#: Words whose ids a worker remembers.
REMEMBERED = 1 << 18
#: Rows of token sums that may be broadcast; more are joined by a shuffle.
BROADCAST_ROWS = 200_000


@cache
def tokenizer(name: str) -> Tokenizer:
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))


@cache
def merger(name: str) -> tuple[tiktoken.Encoding, regex.Pattern] | None:
    """The vocabulary's merges in a faster engine, and its splitting pattern; None if the vocabulary is not of that kind.

    A word's end is a zero byte there, so an ending token is its bytes and a zero; ids must be in merge order.
    """
    plan = json.loads(tokenizer(name).to_str())
    split = next((p for p in plan["pre_tokenizer"].get("pretokenizers", []) if p["type"] == "Split"), None)
    if plan["model"].get("end_of_word_suffix") != "</w>" or not split:
        return None
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in printable]
    byte_of = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(rest)}
    special = {t["content"] for t in plan["added_tokens"]}
    ranks = {bytes(byte_of[c] for c in t.removesuffix("</w>")) + b"\0" * t.endswith("</w>"): i for t, i in plan["model"]["vocab"].items() if t not in special}
    return tiktoken.Encoding(name, pat_str=r"[^\x00]*\x00", mergeable_ranks=ranks, special_tokens={}), regex.compile(split["pattern"]["Regex"])


class WordIds(dict):
    """Ids of words as little-endian bytes. Words never join across a blank in this vocabulary, so a text's ids are its words'."""

    def __init__(self, name: str, kind: str) -> None:
        self.coder, self.kind, self.fast = tokenizer(name), "H" if kind == "<u2" else "I", merger(name)

    def encoded(self, word: str) -> list[int]:
        if self.fast is None or UNUSUAL.search(word) or "<|" in word:
            return self.coder.encode(word, add_special_tokens=False).ids
        engine, pattern = self.fast
        return engine.encode_ordinary("\0".join([*pattern.findall(word.lower()), ""]))

    def __missing__(self, word: str) -> bytes:
        ids = array(self.kind, self.encoded(word)).tobytes()
        if len(self) < REMEMBERED:  # frequent words come early; the rest are encoded each time
            self[word] = ids
        return ids

    def of(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, text.replace("\n", " ").split(" ")))


def id_kind(name: str) -> str:
    return "<u2" if tokenizer(name).get_vocab_size() <= 1 << 16 else "<u4"


def powers(length: int) -> list[int]:
    """Starts of the power-of-two sequences that make up ``length``, and their end."""
    at = [0]
    for bit in reversed(range(length.bit_length())):
        if length >> bit & 1:
            at.append(at[-1] + (1 << bit))
    return at


@dataclass(frozen=True)
class Share:
    """A queue's part in a phase: the phase's first slot and length in the packed stream; of its tokens, those of the queues before and the queue's own."""

    start: int
    length: int
    below: int
    held: int

    def windows(self, window: int, at: int, count: int) -> Iterator[tuple[int, int, int]]:
        """(sequence, offset, length) of the runs that the queue's tokens ``at`` to ``at + count`` of the phase make up, if all sequences are windows."""
        upto, below, length, skew = self.below + self.held, self.below, self.length, self.start % window

        def taken(slot: int) -> int:
            return slot * upto // length - slot * below // length

        def end(k: int) -> int:
            return min(length, (k + 1) * window - skew)

        k = (at * length // self.held + skew) // window
        while k > 0 and taken(end(k - 1)) > at:
            k -= 1
        while count:
            low, high = max(0, k * window - skew), end(k)
            n = min(count, taken(high) - at)
            if n > 0:
                offset = (self.start + low) % window + high * below // length - low * below // length
                yield self.start // window + k, offset + at - taken(low), n
                at, count = at + n, count - n
            k += 1


class Weighted:
    """Phases of the weighted queues. A queue of n tokens and weight w is dry at time n / w; a phase lies between two such times."""

    def __init__(self, totals: list[int], weights: list[float]) -> None:
        self.n, self.w = np.array(totals, np.int64), np.array(weights, np.float64)
        if len(self.w) and not (self.w > 0).all():
            raise ValueError("weights must be positive")
        self.dry = self.n / self.w
        self.times = np.r_[0.0, np.unique(self.dry[self.n > 0])]
        self.sums: dict[int, np.ndarray] = {}

    def taken(self, queue: int, k: int) -> int:
        """Tokens that a queue has given out when phase ``k`` begins."""
        return int(self.n[queue]) if self.dry[queue] <= self.times[k] else min(int(self.n[queue]), int(self.w[queue] * self.times[k]))

    def upto(self, k: int) -> np.ndarray:
        """Running sums over the queues of what they have given out when phase ``k`` begins; those of a few phases are kept."""
        if k not in self.sums:
            if len(self.sums) > 8:
                self.sums.clear()
            given = np.where(self.dry <= self.times[k], self.n, np.minimum(self.n, (self.w * self.times[k]).astype(np.int64)))
            self.sums[k] = np.r_[0, np.cumsum(given)]
        return self.sums[k]

    def shares(self, queue: int, first: int, count: int) -> Iterator[tuple[Share, int, int]]:
        """(share, first token within it, tokens) of a queue's tokens ``first`` to ``first + count``, phase by phase."""
        k = bisect_right(range(len(self.times)), first, key=lambda k: self.taken(queue, k)) - 1
        while count:
            a, b = self.upto(k), self.upto(k + 1)
            before, behind = int(a[queue + 1] - a[queue]), int(b[queue + 1] - b[queue])
            n = min(count, behind - first)
            if n > 0:
                yield Share(int(a[-1]), int(b[-1] - a[-1]), int(b[queue] - a[queue]), behind - before), first - before, n
                first, count = first + n, count - n
            k += 1


@dataclass(frozen=True)
class Layout:
    """Where tokens go: ``weighted`` tokens first, then ``rest`` tokens of the queues without a weight."""

    weighted: Weighted
    rest: int
    window: int

    def pieces(self, shares: Iterator[tuple[Share, int, int]]) -> Iterator[tuple[int, int, int, int]]:
        """(start, length, sequence, offset) of the pieces of a run of tokens, given by its shares."""
        total = int(self.weighted.n.sum()) + self.rest
        full, tail = divmod(total, self.window)
        cuts, done = powers(tail), 0
        for share, at, count in shares:
            for seq, offset, size in share.windows(self.window, at, count):
                while size:
                    n = size
                    if seq >= full:
                        j = bisect_right(cuts, offset) - 1
                        n = min(size, cuts[j + 1] - offset)
                        yield done, n, full + j, offset - cuts[j]
                    else:
                        yield done, n, seq, offset
                    done, offset, size = done + n, offset + n, size - n


def tokenised(docs: DataFrame, *, key: str, text: str, source: str, name: str, end_id: int) -> DataFrame:
    """``key, queue, part, first, n, ids``: the ids of every document and their place in its task's part of the queue."""
    kind = id_kind(name)
    ending = np.array([end_id], kind).tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, part, seen = WordIds(name, kind), TaskContext.get().partitionId(), {}
        for batch in batches:
            queues, first, n, ids = batch.column(1).to_pylist(), [], [], []
            for queue, content in zip(queues, batch.column(2), strict=True):
                ids.append(words.of(content.as_py() or "") + ending)
                n.append(len(ids[-1]) // len(ending))
                first.append(seen.get(queue, 0))
                seen[queue] = first[-1] + n[-1]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([part] * len(n), pa.int32()), pa.array(first, pa.int64()), pa.array(n, pa.int64()), pa.array(ids, pa.binary())], ["key", "queue", "part", "first", "n", "ids"])

    queue = F.coalesce(docs[source].cast("string"), F.lit(""))
    schema = f"key {docs.schema[key].dataType.simpleString()}, queue string, part int, first long, n long, ids binary"
    return docs.select(docs[key].alias("key"), queue.alias("queue"), docs[text].alias("text")).mapInArrow(tidied(run), schema)


def _running(totals: DataFrame, scratch: Scratch) -> DataFrame:
    """``queue, n`` with ``below``, the sum over the queues before it in order of name: range partitions, their sums, and sums within."""
    dealt = scratch.table(totals.repartitionByRange("queue").withColumn("p", F.spark_partition_id()), "totals")
    before = Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
    parts = dealt.groupBy("p").agg(F.sum("n").alias("s")).select("p", F.coalesce(F.sum("s").over(before), F.lit(0)).alias("base"))  # one row a partition
    within = F.coalesce(F.sum("n").over(Window.partitionBy("p").orderBy("queue").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return dealt.join(F.broadcast(parts), "p").select("queue", F.col("n").alias("total"), (F.col("base") + within).alias("below"))


def pack(docs: DataFrame, scratch: Scratch, *, key: str = "doc_id", text: str = "text", source: str = "source", name: str = "word_bpe_49k", end_id: int = 2, window: int = 4096, weights: dict[str, float] | None = None, with_ids: bool = False) -> DataFrame:
    """Pieces of all documents in windows of ``window`` tokens, mixed by ``weights`` while these queues last, then by each source's share of the other tokens.

    Columns: the key, ``queue, start, length, ids_crc32, doc_tokens, sequence_id, offset`` and, with
    ``with_ids``, the piece's ids as an array.
    """
    held = scratch.table(tokenised(docs, key=key, text=text, source=source, name=name, end_id=end_id), "ids")
    sums = scratch.table(held.groupBy("queue", "part").agg(F.sum("n").alias("n")), "sums")
    before = Window.partitionBy("queue").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("queue", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    totals, weights = sums.groupBy("queue").agg(F.sum("n").alias("n")), weights or {}
    own = totals.sparkSession.createDataFrame([(q,) for q in weights], "queue string")
    first = {r["queue"]: r["n"] for r in totals.join(F.broadcast(own), "queue", "left_semi").collect()}
    index = {q: i for i, q in enumerate(sorted(first))}
    plan = Weighted([first[q] for q in index], [weights[q] for q in index])
    ranked = _running(totals.join(F.broadcast(own), "queue", "left_anti"), scratch)
    rest = ranked.agg(F.coalesce(F.sum("total"), F.lit(0))).first()[0]
    layout, kind = Layout(plan, rest, window), id_kind(name)
    offsets = scratch.table(offsets.join(ranked, "queue", "left"), "offsets")
    if offsets.count() <= BROADCAST_ROWS:
        offsets = F.broadcast(offsets)

    def shares(queue: str, at: int, count: int, total: int | None, below: int | None) -> Iterator[tuple[Share, int, int]]:
        return layout.weighted.shares(index[queue], at, count) if total is None else iter([(Share(int(plan.n.sum()), rest, below, total), at, count)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            queues, firsts, counts, blobs, totals, belows = (batch.column(i).to_pylist() for i in range(1, 7))
            pieces: list[bytes] = []
            for i, (queue, first, n, blob, total, below) in enumerate(zip(queues, firsts, counts, blobs, totals, belows, strict=True)):
                ids = np.frombuffer(blob, kind).astype("<u4")
                for start, size, seq, offset in layout.pieces(shares(queue, first, n, total, below)):
                    own = ids[start : start + size].tobytes()
                    rows.append((i, start, size, zlib.crc32(own), n, seq, offset))
                    if with_ids:
                        pieces.append(own)
            at, *rest = (np.array(c, np.int64) for c in zip(*rows, strict=True)) if rows else [np.empty(0, np.int64)] * 7
            out = [batch.column(0).take(pa.array(at)), batch.column(1).take(pa.array(at)), *map(pa.array, rest)]
            if with_ids:
                out.append(pa.array([np.frombuffer(p, "<u4").astype(np.int64) for p in pieces], pa.list_(pa.int64())))
            yield pa.RecordBatch.from_arrays(out, names)

    schema = T.StructType([T.StructField("key", docs.schema[key].dataType), T.StructField("queue", T.StringType())])
    for c in ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"):
        schema = schema.add(c, T.LongType())
    if with_ids:
        schema = schema.add("ids", T.ArrayType(T.LongType()))
    names = schema.names
    placed = held.join(offsets, ["queue", "part"]).select("key", "queue", (F.col("first") + F.col("base")).alias("first"), "n", "ids", "total", "below")
    return placed.mapInArrow(tidied(run), schema).withColumnRenamed("key", key)
