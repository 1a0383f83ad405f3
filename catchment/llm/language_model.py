"""N-gram language model scores from a log-frequency Bloom filter.

Counts of words and word pairs are quantised to levels of a logarithmic scale. An n-gram of level q is put
into the filter under q + 1 keys, one a level, so that its count is read back by probing level after level until
one is missing: a false positive can only raise a count, and the more levels that would take the rarer it is.
Probability of a word after another: ``(c(ab) + mu * P(b)) / (c(a) + mu)`` with
``P(b) = (c(b) + 0.5) / (N + 0.5 (V + 1))``, all counts read from the filter.

The filter is as large as the corpus asks for: every block of it is made by one task from the summed counts of the
n-grams whose hash falls into it, and has ``bits_per_key`` bits for each key that it holds, whatever their number; the number
of blocks follows the bytes of the training text. So the rate of false positives (1 to 2 % a level at 12 bits) is the same at every
size. A filter of at most ``broadcast_bytes`` is broadcast to the workers. A larger one stays where it is, in shelves of neighbouring blocks, and the distinct
n-grams of each batch of ``EXCHANGED`` tokens travel to the shelves, a row a batch and shelf, and their levels back; both ways give equal scores.

A task sums what it has read before anything is shuffled, and hands it on as one row a block that holds sorted hashes, words and counts
as bytes; no n-gram ever is a row of its own.

The exact word counts for the baseline score are a table. Its head, the words that are most frequent in all rows, learned from or not, at most
``head_words`` of them, is broadcast; every other word of a document meets its count in a join on the word. No key of that join is hot,
since a word with more than a ``head_words``-th of all tokens is in the head.

Defined results: a null text is empty and holds the end token alone; without training rows N and V are 0 and
known counts 0; repeated rows are scored each (``row`` tells them apart); an empty table gives an empty result;
texts of any length are taken in by pieces; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import Scratch, tidied, tidied_group

END = b"\n"
#: Bytes of training text that one block of the filter stands for, and the least number of blocks.
BLOCK_TEXT, LEAST_BLOCKS = 2 << 20, 64
#: Tokens that a task sums before it hands partial counts on, and that it scores together.
SUMMED, SCORED = 1_000_000, 300_000
#: Tokens of a batch that asks a filter which is not broadcast, bytes of training text that a shelf of that filter stands for, and n-grams that are looked up there at once.
EXCHANGED, SHELF_TEXT, PROBED = 1_200_000, 24 << 20, 1 << 20
#: Bytes of a text that are taken in at once.
PIECE = 4 << 20
_BLANK = re.compile(rb"[\t-\r ]")
LEVEL_BASE = 1.5
MAX_LEVEL = 56
#: Levels and their counts: the middle of each level's range.
LEVEL_COUNTS = np.r_[0.0, np.array([1.0 if q == 0 else (LEVEL_BASE**q + LEVEL_BASE ** (q + 1)) / 2 for q in range(MAX_LEVEL + 1)])]
BITS_PER_KEY, PROBES = 12, 3


def words(text: str | None) -> Iterator[list[bytes]]:
    """Lower-cased words of a text, piece by piece, and the end token, which no word equals."""
    raw = (text or "").encode("utf-8", "surrogatepass").lower()
    at = 0
    while len(raw) - at > PIECE and (cut := _BLANK.search(raw, at + PIECE)):
        yield raw[at : cut.start()].split()
        at = cut.end()
    last = raw[at:].split()
    last.append(END)
    yield last


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def pair_hash(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return mixed(first * np.uint64(0x9E3779B97F4A7C15) + (second ^ np.uint64(0xD6E8FEB86659FD93)))


def word_hashes(kinds: list[bytes]) -> np.ndarray:
    return mixed(np.fromiter((xxhash.xxh64_intdigest(w, 1) for w in kinds), np.uint64, len(kinds)))


class Numbers(dict):
    """Words numbered as they come; the end token is 0."""

    def __init__(self) -> None:
        self[END] = 0

    def __missing__(self, word: bytes) -> int:
        self[word] = n = len(self)
        return n

    def of(self, found: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, found), np.int64, len(found))


def levels(count: np.ndarray) -> np.ndarray:
    """Level of each count of 1 or more."""
    return np.minimum(np.log(np.maximum(count, 1)) / math.log(LEVEL_BASE) + 1e-9, MAX_LEVEL).astype(np.int64)


def _slot(h: np.ndarray, level: int, size: np.ndarray | int) -> tuple[np.ndarray, np.ndarray]:
    """Word of its block, and the bits in that word, that hold one level of an n-gram."""
    one = mixed(h + np.uint64(0x632BE59BD9B4E019 * (level + 1) % (1 << 64)))
    bits = np.zeros(len(h), np.uint64)
    for k in range(PROBES):
        bits |= np.uint64(1) << ((one >> np.uint64(6 * k)) & np.uint64(63))
    return ((one >> np.uint64(32)) * np.asarray(size, np.uint64)) >> np.uint64(32), bits


def block_bits(h: np.ndarray, count: np.ndarray, bits_per_key: int = BITS_PER_KEY) -> np.ndarray:
    """One block, in 64-bit words, from its distinct n-grams' counts; sized by the number of keys."""
    level = levels(count)
    bits = np.zeros(max(1, -(-int((level + 1).sum()) * bits_per_key // 64)), np.uint64)
    q = 0
    while len(h):
        at, mask = _slot(h, q, len(bits))
        np.bitwise_or.at(bits, at.astype(np.int64), mask)
        q += 1
        h, level = h[level >= q], level[level >= q]
    return bits


@dataclass
class LogFrequencyFilter:
    """Blocks end to end; an n-gram's block is the top of its hash, and ``start`` has where each begins."""

    bits: np.ndarray
    start: np.ndarray

    @staticmethod
    def of(blocks: list[np.ndarray]) -> LogFrequencyFilter:
        return LogFrequencyFilter(np.concatenate(blocks), np.r_[0, np.cumsum([len(b) for b in blocks])].astype(np.int64))

    def levels(self, h: np.ndarray, first: int = 0, n_blocks: int | None = None) -> np.ndarray:
        """1 and the level of each n-gram, 0 where it is absent. ``first``, ``n_blocks``: of the whole filter's blocks, those from ``first`` on are here."""
        block = block_of(h, n_blocks or len(self.start) - 1) - first
        base, size = self.start[block], np.diff(self.start)[block]
        found, open_ = np.zeros(len(h), np.uint8), np.arange(len(h))
        for q in range(MAX_LEVEL + 1):
            at, mask = _slot(h, q, size)
            there = self.bits[at.astype(np.int64) + base] & mask == mask
            open_, h, base, size = open_[there], h[there], base[there], size[there]
            if not len(open_):
                break
            found[open_] = q + 1
        return found


def block_of(h: np.ndarray, n_blocks: int) -> np.ndarray:
    return (h >> np.uint64(64 - (n_blocks.bit_length() - 1))).astype(np.int64) if n_blocks > 1 else np.zeros(len(h), np.int64)


def n_blocks_for(text_bytes: int) -> int:
    """A power of two, so many that a block's counts fit a task whatever the corpus."""
    return 1 << max(LEAST_BLOCKS - 1, text_bytes // BLOCK_TEXT).bit_length()


def n_shelves_for(text_bytes: int, n_blocks: int) -> int:
    """A power of two: shelves whose n-grams asked for fit a task, several blocks each."""
    return min(n_blocks, 1 << max(LEAST_BLOCKS - 1, text_bytes // SHELF_TEXT).bit_length())


def _cut(block: np.ndarray, n_blocks: int) -> np.ndarray:
    return np.searchsorted(block, np.arange(n_blocks + 1))


def partial_counts(docs: DataFrame, n_blocks: int) -> DataFrame:
    """What each task counts of ``text, learn``, one row a block: words with their counts in all rows and in those learned from, pair hashes with theirs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        numbers, held, flags, load = Numbers(), [], [], 0

        def out() -> pa.RecordBatch:
            ids = np.concatenate(held)
            taught = np.repeat(np.array(flags, bool), [len(x) for x in held])
            kinds = list(numbers)
            h = word_hashes(kinds)
            n_all, n = np.bincount(ids, minlength=len(kinds)), np.bincount(ids[taught], minlength=len(kinds))
            order = np.argsort(h)
            at = _cut(block_of(h[order], n_blocks), n_blocks)
            # a piece that goes on is preceded by the last word before it, a text by the end token
            pairs, k = np.unique((np.r_[0, ids[:-1]] << 32 | ids)[taught], return_counts=True)
            hp = pair_hash(h[pairs >> 32], h[pairs & 0xFFFFFFFF])
            by = np.argsort(hp)
            hp, k = hp[by], k[by]
            cut = _cut(block_of(hp, n_blocks), n_blocks)
            rows = [
                (b, b" ".join(kinds[i] for i in order[at[b] : at[b + 1]].tolist()), n_all[order[at[b] : at[b + 1]]].astype("<i8").tobytes(), n[order[at[b] : at[b + 1]]].astype("<i8").tobytes(), hp[cut[b] : cut[b + 1]].tobytes(), k[cut[b] : cut[b + 1]].astype("<u4").tobytes())
                for b in range(n_blocks)
                if at[b + 1] > at[b] or cut[b + 1] > cut[b]
            ]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), *[pa.binary()] * 5), strict=True)], ["block", "words", "n_all", "n", "h", "k"])

        for batch in batches:
            for text, learn in zip(batch.column(0), batch.column(1).to_pylist(), strict=True):
                for found in words(text.as_py()):
                    held.append(numbers.of(found))
                    flags.append(bool(learn))
                    load += len(found)
                if load >= SUMMED:
                    yield out()
                    numbers, held, flags, load = Numbers(), [], [], 0
        if held:
            yield out()

    return docs.select("text", "learn").mapInArrow(tidied(run), "block int, words binary, n_all binary, n binary, h binary, k binary")


def _merged_words(table: pa.Table) -> tuple[list[bytes], np.ndarray]:
    """Distinct words of a block's rows and their two summed counts."""
    sums: dict[bytes, list[int]] = {}
    for joined, n_all, n in zip(*(table.column(c).to_pylist() for c in ("words", "n_all", "n")), strict=True):
        if n_all:
            for word, a, b in zip(joined.split(b" "), np.frombuffer(n_all, "<i8").tolist(), np.frombuffer(n, "<i8").tolist(), strict=True):
                if one := sums.get(word):
                    one[0] += a
                    one[1] += b
                else:
                    sums[word] = [a, b]
    return list(sums), np.array(list(sums.values()), np.int64).reshape(-1, 2)


def counted(docs: DataFrame, scratch: Scratch, *, text_bytes: int, bits_per_key: int = BITS_PER_KEY) -> tuple[DataFrame, int]:
    """One row a block: ``block, words, n_all, n`` (exact counts), ``tokens, kinds`` (their sums over what was learned from) and ``bits`` of the filter; and the number of blocks."""
    n_blocks = n_blocks_for(text_bytes)

    def whole(table: pa.Table) -> pa.Table:
        kinds, n = _merged_words(table)
        learned = n[:, 1] > 0
        h = np.concatenate([np.empty(0, np.uint64), *(np.frombuffer(x, "<u8") for x in table.column("h").to_pylist())])
        k = np.concatenate([np.empty(0, np.uint32), *(np.frombuffer(x, "<u4") for x in table.column("k").to_pylist())]).astype(np.int64)
        order = np.argsort(h, kind="stable")
        h, k = h[order], k[order]
        edge = np.flatnonzero(np.r_[True, h[1:] != h[:-1]][: len(h)])
        pairs = np.add.reduceat(k, edge) if len(edge) else k
        bits = block_bits(np.r_[word_hashes(kinds)[learned], h[edge]], np.r_[n[learned, 1], pairs], bits_per_key)
        columns = [[table.column("block")[0].as_py()], [kinds], [n[:, 0].tolist()], [n[:, 1].tolist()], [int(n[:, 1].sum())], [int(learned.sum())], [bits.tobytes()]]
        return pa.table([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.list_(pa.binary()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["block", "words", "n_all", "n", "tokens", "kinds", "bits"])

    made = partial_counts(docs, n_blocks).groupBy("block").applyInArrow(tidied_group(whole), "block int, words array<binary>, n_all array<long>, n array<long>, tokens long, kinds long, bits binary")
    return scratch.table(made, "counted"), n_blocks


def head_threshold(counts: DataFrame, head_words: int, top: int = 1 << 16) -> int:
    """The least count in all rows above which at most ``head_words`` words lie."""
    rows = counts.groupBy(F.least("n_all", F.lit(top)).alias("n")).agg(F.count("*").alias("k")).orderBy(F.desc("n")).collect()
    room, least = head_words, top + 1
    for r in rows:
        if r["k"] > room:
            break
        room, least = room - r["k"], r["n"]
    return least


def fetched(table: DataFrame, n_blocks: int) -> LogFrequencyFilter:
    """The filter on the driver, block by block."""
    blocks = [np.zeros(1, np.uint64)] * n_blocks
    for r in table.select("block", "bits").toLocalIterator():
        blocks[r["block"]] = np.frombuffer(r["bits"], np.uint64)
    return LogFrequencyFilter.of(blocks)


def _sums(value: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Sums over each text of a value a token."""
    return np.add.reduceat(value, np.r_[0, ends[:-1]]) if len(ends) else value


@dataclass
class Group:
    """Texts that are scored together: numbers of their tokens, end to end; where texts end; hashes of the distinct words and pairs."""

    ids: np.ndarray
    ends: np.ndarray
    word: np.ndarray
    pair: np.ndarray
    pair_at: np.ndarray

    @staticmethod
    def of(ids: np.ndarray, ends: np.ndarray, word: np.ndarray) -> Group:
        pairs, at = np.unique(np.r_[0, ids[:-1]] << 32 | ids, return_inverse=True)
        return Group(ids, ends, word, pair_hash(word[pairs >> 32], word[pairs & 0xFFFFFFFF]), at)

    def scores(self, word_levels: np.ndarray, pair_levels: np.ndarray, mu: float, norm: float) -> np.ndarray:
        """Log10 probability of each text from the levels of its words and pairs."""
        one = LEVEL_COUNTS[word_levels]
        prior = mu * (one + 0.5) / norm
        start = one[np.r_[0, self.ids[:-1]]]
        p = (LEVEL_COUNTS[pair_levels][self.pair_at] + prior[self.ids]) / (start + mu)
        return _sums(np.log10(np.minimum(p, 1.0)), self.ends)


def _grouped(batches: Iterator[pa.RecordBatch], tokens: int) -> Iterator[tuple[list, list[bytes], np.ndarray, np.ndarray]]:
    """(keys, distinct words, token numbers, text ends) of groups of some ``tokens`` tokens from ``key, text``."""
    keys, numbers, held, sizes, load = [], Numbers(), [], [], 0
    for batch in batches:
        for key, text in zip(batch.column(0), batch.column(1), strict=True):
            own = [numbers.of(found) for found in words(text.as_py())]
            held += own
            sizes.append(sum(map(len, own)))
            keys.append(key)
            load += sizes[-1]
            if load >= tokens:
                yield keys, list(numbers), np.concatenate(held), np.cumsum(sizes)
                keys, numbers, held, sizes, load = [], Numbers(), [], [], 0
    if keys:
        yield keys, list(numbers), np.concatenate(held), np.cumsum(sizes)


RARE = "rare array<struct<word:binary,k:int>>"


def score(docs: DataFrame, learn: Column, scratch: Scratch, *, key: str = "doc_id", text: str = "text", mu: float = 200.0, bits_per_key: int = BITS_PER_KEY, broadcast_bytes: int = 128 << 20, head_words: int = 1 << 17) -> DataFrame:
    """``key, n_tokens, n_known, train_tokens, base_score, score`` of every document, learned from the rows that ``learn`` marks."""
    rows = docs.select(docs[key].alias("key"), docs[text].alias("text"))
    marked = docs.select(docs[text].alias("text"), F.coalesce(learn, F.lit(False)).alias("learn"))
    context = docs.sparkSession.sparkContext
    text_bytes = marked.where("learn").agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    blocks, n_blocks = counted(marked, scratch, text_bytes=text_bytes, bits_per_key=bits_per_key)
    total, kinds, filter_bytes = blocks.agg(*[F.coalesce(F.sum(c), F.lit(0)) for c in ("tokens", "kinds", F.octet_length("bits"))]).first()
    counts = blocks.select(F.explode(F.arrays_zip("words", "n_all", "n")).alias("w")).select(F.col("w.words").alias("word"), "w.n_all", "w.n")
    least = head_threshold(counts, head_words)
    taken = counts.where(F.col("n_all") >= least).select("word", "n").toArrow()
    head = context.broadcast(dict(zip(taken.column("word").to_pylist(), taken.column("n").to_pylist(), strict=True)))
    norm = total + 0.5 * (kinds + 1)
    log_norm = math.log10(norm)
    kind = docs.schema[key].dataType.simpleString()

    def looked_up(mark: Callable[[Group], np.ndarray] | None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
        """A row a text: exact parts of the baseline score, rare words for the join, and the score that ``mark`` gives; without it, a row a batch that holds its tokens."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known, part, serial = head.value, TaskContext.get().partitionId() << 33, 0
            for keys, distinct, ids, ends in _grouped(batches, SCORED if mark else EXCHANGED):
                c = np.fromiter((known.get(w, -1) for w in distinct), np.int64, len(distinct))
                seen, n = c > 0, len(ends)
                log = np.where(c >= 0, np.log10(np.maximum(c, 0) + 0.5), 0.0)
                # words of the tail, once a text
                rare = np.flatnonzero(c[ids] < 0)
                own, times = np.unique(np.searchsorted(ends, rare, "right") << 32 | ids[rare], return_counts=True)
                pairs = pa.StructArray.from_arrays([pa.array([distinct[i] for i in (own & 0xFFFFFFFF).tolist()], pa.binary()), pa.array(times.astype(np.int32))], ["word", "k"])
                starts = np.searchsorted(own, np.arange(n + 1) << 32)
                at = part + serial + np.arange(n)
                word = word_hashes(distinct)
                columns = [pa.array([k.as_py() for k in keys], keys[0].type), pa.array(at), pa.array(np.diff(np.r_[0, ends])), pa.array(_sums(seen[ids].astype(np.int64), ends)), pa.array(_sums(log[ids], ends)), pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pairs)]
                names = ["key", "row", "n_tokens", "n_known", "base", "rare"]
                if mark:
                    yield pa.RecordBatch.from_arrays([*columns, pa.array(mark(Group.of(ids, ends, word)))], [*names, "score"])
                else:
                    none = [pa.nulls(n, pa.binary())] * 3
                    yield pa.RecordBatch.from_arrays([*columns, *none], [*names, "ids", "ends", "words"])
                    batch = [pa.array([x.tobytes()]) for x in (ids.astype("<u4"), ends.astype("<i8"), word)]
                    yield pa.RecordBatch.from_arrays([pa.nulls(1, keys[0].type), pa.array([part + serial]), *(pa.nulls(1, c.type) for c in columns[2:]), *batch], [*names, "ids", "ends", "words"])
                serial += n

        return tidied(run)

    shape = f"key {kind}, row long, n_tokens long, n_known long, base double, {RARE}"
    if filter_bytes <= broadcast_bytes:
        model = context.broadcast(fetched(blocks, n_blocks))

        def scored_here(group: Group) -> np.ndarray:
            return group.scores(model.value.levels(group.word), model.value.levels(group.pair), mu, norm)

        texts = scored = scratch.table(rows.mapInArrow(looked_up(scored_here), f"{shape}, score double"), "scored")
        model.destroy()
    else:
        held = scratch.table(rows.mapInArrow(looked_up(None), f"{shape}, ids binary, ends binary, words binary"), "hashed")
        asking = held.where("ids is not null").select(F.col("row").alias("batch"), "ids", "ends", "words")
        found = exchanged(asking, blocks, n_blocks, n_shelves_for(text_bytes, n_blocks), mu, norm)
        texts = held.where("ids is null").drop("ids", "ends", "words")
        # the tail below reads the texts alone: from the join, it would have every batch scored once more
        scored = texts.drop("rare").join(found, "row")
    head.destroy()
    tail = texts.select("row", F.explode("rare").alias("r")).select("row", "r.word", "r.k").join(counts.where(F.col("n_all") < least), "word", "left")
    seen = F.col("n") > 0
    tail = tail.groupBy("row").agg(F.sum(F.when(seen, F.col("k")).otherwise(0)).alias("more"), F.sum(F.col("k") * F.log10(F.coalesce("n", F.lit(0)) + 0.5)).alias("add"))
    out = scored.drop("rare").join(tail, "row", "left")
    return out.select(
        F.col("key").alias(key),
        "row",
        "n_tokens",
        (F.col("n_known") + F.coalesce("more", F.lit(0))).alias("n_known"),
        F.lit(total).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("add", F.lit(0.0)) - F.col("n_tokens") * F.lit(log_norm)).alias("base_score"),
        "score",
    )


def exchanged(asking: DataFrame, blocks: DataFrame, n_blocks: int, n_shelves: int, mu: float, norm: float) -> DataFrame:
    """``row, score`` of the texts in batches ``batch, ids, ends, words`` (token numbers, where texts end, hashes of the words numbered) where the filter is too large to be broadcast; a batch's rows count from its number on.

    Batches send their distinct n-grams, sorted, to the shelves, one row a batch and shelf, and get their levels back.
    """
    depth = n_blocks // n_shelves

    def opened(ids: bytes, ends: bytes, words: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return np.frombuffer(ids, "<u4").astype(np.int64), np.frombuffer(ends, "<i8"), np.frombuffer(words, np.uint64)

    def probes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k, *own in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                ids, _, word = opened(*own)
                pairs = np.unique(np.r_[0, ids[:-1]] << 32 | ids)
                h = np.unique(np.r_[word, pair_hash(word[pairs >> 32], word[pairs & 0xFFFFFFFF])])
                cut = _cut(block_of(h, n_shelves), n_shelves)
                full = np.flatnonzero(np.diff(cut)).tolist()
                yield pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array([k] * len(full), pa.int64()), pa.array([h[cut[b] : cut[b + 1]].tobytes() for b in full], pa.binary())], ["shelf", "batch", "h"])

    def answers(held: pa.Table, asked: pa.Table) -> pa.Table:
        if not asked.num_rows:
            return asked.select(["batch", "shelf"]).append_column("levels", pa.array([], pa.binary()))
        shelf, here = asked.column("shelf")[0].as_py(), [np.zeros(1, np.uint64)] * depth
        for b, bits in zip(held.column("block").to_pylist(), held.column("bits").to_pylist(), strict=True):
            here[b - shelf * depth] = np.frombuffer(bits, np.uint64)
        sieve, listed = LogFrequencyFilter.of(here), asked.column("h").to_pylist()
        h, ends = np.frombuffer(b"".join(listed), np.uint64), np.cumsum([len(x) // 8 for x in listed])
        found = b"".join(sieve.levels(h[a : a + PROBED], shelf * depth, n_blocks).tobytes() for a in range(0, len(h), PROBED))
        return pa.table({"batch": asked.column("batch"), "shelf": asked.column("shelf"), "levels": pa.array([found[a:b] for a, b in zip(np.r_[0, ends[:-1]].tolist(), ends.tolist(), strict=True)], pa.binary())})

    def finish(own: pa.Table, found: pa.Table) -> pa.Table:
        group = Group.of(*opened(*(own.column(c)[0].as_py() for c in ("ids", "ends", "words"))))
        h = np.unique(np.r_[group.word, group.pair])
        level = np.frombuffer(b"".join(x for _, x in sorted(zip(found.column("shelf").to_pylist(), found.column("levels").to_pylist(), strict=True))), np.uint8)
        scores = group.scores(level[np.searchsorted(h, group.word)], level[np.searchsorted(h, group.pair)], mu, norm)
        return pa.table({"row": pa.array(own.column("batch")[0].as_py() + np.arange(len(scores))), "score": pa.array(scores)})

    asked = asking.mapInArrow(tidied(probes), "shelf int, batch long, h binary")
    shelves = blocks.select(F.floor(F.col("block") / depth).cast("int").alias("shelf"), "block", "bits")
    found = shelves.groupBy("shelf").cogroup(asked.groupBy("shelf")).applyInArrow(tidied_group(answers), "batch long, shelf int, levels binary")
    return asking.groupBy("batch").cogroup(found.groupBy("batch")).applyInArrow(tidied_group(finish), "row long, score double")
