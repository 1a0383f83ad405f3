"""Benchmark decontamination with an FM-index per shard of training text.

A shard is some ``SHARD_WORDS`` words of documents. Its words become symbols of the benchmark's own
vocabulary, all other words one divider; stretches between dividers that are shorter than the shortest
test phrase cannot hold a match and are left out, which loses nothing. The rest is indexed; all test
phrases are searched backwards at once through wavelet ranks, their occurrences located from sampled
suffix positions, and the occurrences of a document merged into removal spans.

The benchmark is read in blocks of at most ``block_bytes`` bytes, each of them broadcast, so that a
worker holds one block at a time whatever the benchmark's size. One scan of the documents, no shuffle.

Defined results: null texts and items have no words; an item shorter than a window, but not empty, is
one window; repeated rows and repeated items each count; an empty benchmark marks nothing; further columns
are ignored. An item id is compared as text; an item without an id is sought and cut like any other, but counts in no
``n_items``.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .fm_index import FMIndex
from .shared import tidied

SHARD_WORDS = 1_000_000
#: Bytes of separators become spaces, A-Z lower case; all of 0x80 and above belongs to words.
FOLDED = bytes(c + 32 if 65 <= c <= 90 else c if chr(c).isdigit() and c < 128 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
WORD = re.compile("[0-9A-Za-z\x80-\U0010ffff]+")


def words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(FOLDED).split()


@dataclass
class Phrases:
    """Test phrases of a block of items: vocabulary, and for each length the distinct windows with their items."""

    vocabulary: dict[bytes, int]
    windows: dict[int, tuple[np.ndarray, list[tuple[str, ...]]]]


def phrases(items: list[tuple[str | None, str | None]], window: int) -> Phrases:
    vocabulary: dict[bytes, int] = {}
    owners: dict[int, dict[tuple[int, ...], set[str]]] = {}
    for item, text in items:
        ids = [vocabulary.setdefault(w, len(vocabulary) + 1) for w in words(text)]
        size = min(window, len(ids))
        for i in range(len(ids) - size + 1 if size else 0):
            owners.setdefault(size, {}).setdefault(tuple(ids[i : i + size]), set()).update(() if item is None else (item,))
    return Phrases(vocabulary, {n: (np.array(list(w), np.int64).reshape(-1, n), [tuple(sorted(x)) for x in w.values()]) for n, w in owners.items()})


def occurrences(texts: list[list[bytes]], sought: Phrases) -> tuple[np.ndarray, np.ndarray, list[set[str]]]:
    """Covered words of a shard (a flag each, texts end to end), text starts, and each text's items."""
    starts = np.r_[0, np.cumsum([len(t) for t in texts])].astype(np.int64)
    covered, found = np.zeros(int(starts[-1]), bool), [set() for _ in texts]
    if not sought.windows or not len(covered):
        return covered, starts, found
    get, shortest = sought.vocabulary.get, min(sought.windows)
    symbols = np.empty(int(starts[-1]) + len(texts), np.int32)  # with a zero behind each text
    for i, t in enumerate(texts):
        a = int(starts[i]) + i
        symbols[a : a + len(t)] = np.fromiter(map(get, t, repeat(0)), np.int32, len(t))
        symbols[a + len(t)] = 0
    edge = np.flatnonzero(symbols == 0)
    first, size = np.r_[0, edge[:-1] + 1], np.diff(np.r_[-1, edge]) - 1
    long = size >= shortest
    if not long.any():
        return covered, starts, found
    at = np.concatenate([np.arange(a, a + n + 1) for a, n in zip(first[long].tolist(), size[long].tolist(), strict=True)])
    index = FMIndex(symbols[at], len(sought.vocabulary))
    step = np.zeros(len(symbols) + 1, np.int32)
    for n, (patterns, owners) in sought.windows.items():
        low, high = index.search(patterns)
        hits = np.flatnonzero(high > low)
        count = (high - low)[hits]
        if not len(hits):
            continue
        rows = np.repeat(low[hits] - np.r_[0, np.cumsum(count)[:-1]], count) + np.arange(int(count.sum()))
        where = at[index.locate(rows)]
        np.add.at(step, where, 1)
        np.add.at(step, where + n, -1)
        text = np.searchsorted(edge[np.searchsorted(edge, starts[1:] + np.arange(len(texts)))], where)
        pairs = np.unique(text * len(patterns) + np.repeat(hits, count))
        for t, p in zip((pairs // len(patterns)).tolist(), (pairs % len(patterns)).tolist(), strict=True):
            found[t].update(owners[p])
    keep = np.ones(len(symbols), bool)
    keep[starts[1:] + np.arange(len(texts))] = False
    return (np.cumsum(step[:-1]) > 0)[keep], starts, found


def spans(covered: np.ndarray) -> list[tuple[int, int]]:
    """Merged removal spans, as first word and the word behind."""
    ends = np.flatnonzero(np.diff(np.r_[0, covered.astype(np.int8), 0]))
    return list(zip(ends[::2].tolist(), ends[1::2].tolist(), strict=True))


def without(text: str, cut: list[tuple[int, int]]) -> str:
    """``text`` without the words of the spans and what stands between them."""
    at = [m.span() for m in WORD.finditer(text)]
    out, last = [], 0
    for a, b in cut:
        out.append(text[last : at[a][0]])
        last = at[b - 1][1]
    return "".join([*out, text[last:]])


def blocks(items: DataFrame, *, key: str, text: str, window: int, block_bytes: int) -> list[Broadcast]:
    """The benchmark's phrases, broadcast in blocks."""
    context = items.sparkSession.sparkContext
    rows = items.select(items[key].cast("string").alias("key"), items[text].alias("text"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = -(-size // block_bytes) or 1
    out, block, held = [], 0, set()

    def close() -> None:
        out.append(context.broadcast(phrases(sorted(held, key=lambda x: (x[0] is None, x[0] or "", x[1])), window)))
        held.clear()

    # one pass over the items, block after block
    dealt = rows.withColumn("block", F.pmod(F.xxhash64("key", "text"), F.lit(n)))
    for r in (dealt.repartitionByRange(n, "block").sortWithinPartitions("block") if n > 1 else dealt).toLocalIterator():
        if r["block"] != block and held:
            close()
        block = r["block"]
        held.add((r["key"], r["text"] or ""))
    close()
    return out


def loaded(parts: list[Broadcast]) -> Iterator[Phrases]:
    """The blocks one after the other; of several, a worker holds one at a time."""
    for part in parts:
        yield part.value
        if len(parts) > 1:
            part.__dict__.pop("_value", None)


@dataclass
class Judged:
    """A shard's batches with, for each of its rows, the words, the covered words and the items."""

    batches: list[pa.RecordBatch]
    texts: list[str | None]
    covered: list[np.ndarray]
    items: list[set[str]]

    def cuts(self) -> list[list[tuple[int, int]]]:
        return [spans(c) if c.any() else [] for c in self.covered]


def shards(batches: Iterator[pa.RecordBatch], at: int, parts: list[Broadcast]) -> Iterator[Judged]:
    """The batches in shards of some ``SHARD_WORDS`` words (one row at least), searched for all blocks of phrases."""
    held: list[pa.RecordBatch] = []
    texts: list[str | None] = []
    split: list[list[bytes]] = []

    def judged() -> Judged:
        covered, found = np.zeros(sum(map(len, split)), bool), [set() for _ in split]
        for block in loaded(parts):
            new, _, more = occurrences(split, block)
            covered |= new
            for a, b in zip(found, more, strict=True):
                a |= b
        ends = np.cumsum([len(w) for w in split])
        return Judged(list(held), list(texts), np.split(covered, ends[:-1]), found)

    for batch in batches:
        start, load = 0, sum(map(len, split))
        content = batch.column(at).to_pylist()
        for i, t in enumerate(content):
            texts.append(t)
            split.append(words(t))
            load += len(split[-1])
            if load >= SHARD_WORDS or len(texts) >= 100_000:
                held.append(batch.slice(start, i + 1 - start))
                yield judged()
                held.clear(), texts.clear(), split.clear()
                start, load = i + 1, 0
        if start < batch.num_rows:
            held.append(batch.slice(start))
    if texts:
        yield judged()


def contaminated(docs: DataFrame, items: DataFrame, *, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text", window: int = 10, block_bytes: int = 8 << 20) -> DataFrame:
    """``key, n_words, n_hit, n_items, items_sha256, contaminated, spans`` of every document; spans count words."""
    parts = blocks(items, key=item_key, text=item_text, window=window, block_bytes=block_bytes)
    span = pa.struct([("start", pa.int64()), ("end", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for shard in shards(batches, 1, parts):
            n_hit = [int(c.sum()) for c in shard.covered]
            sha = [hashlib.sha256(",".join(sorted(f)).encode()).hexdigest() for f in shard.items]
            cut = pa.array([[{"start": a, "end": b} for a, b in c] for c in shard.cuts()], pa.list_(span))
            keys = pa.concat_arrays([b.column(0) for b in shard.batches])
            columns = [keys, pa.array([len(c) for c in shard.covered], pa.int64()), pa.array(n_hit, pa.int64()), pa.array([len(f) for f in shard.items], pa.int64()), pa.array(sha, pa.string())]
            yield pa.RecordBatch.from_arrays([*columns, pa.array([n > 0 for n in n_hit], pa.bool_()), cut], names)

    schema = f"key {docs.schema[key].dataType.simpleString()}, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, spans array<struct<start:long,end:long>>"
    names = ["key", "n_words", "n_hit", "n_items", "items_sha256", "contaminated", "spans"]
    return docs.select(docs[key].alias("key"), docs[text].alias("text")).mapInArrow(tidied(run), schema).withColumnRenamed("key", key)


def decontaminated(docs: DataFrame, items: DataFrame, *, text: str = "text", length: str | None = "n_chars", item_key: str = "item_id", item_text: str = "text", window: int = 10, block_bytes: int = 8 << 20) -> DataFrame:
    """All rows and columns, the texts without their removal spans and ``length`` set anew; a text of which no word is left goes."""
    parts = blocks(items, key=item_key, text=item_text, window=window, block_bytes=block_bytes)
    at = docs.columns.index(text)
    size_at = docs.columns.index(length) if length else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for shard in shards(batches, at, parts):
            cuts, start = shard.cuts(), 0
            for batch in shard.batches:
                own = slice(start, start + batch.num_rows)
                start += batch.num_rows
                texts = [without(t, c) if c else t for t, c in zip(shard.texts[own], cuts[own], strict=True)]
                columns = batch.columns
                columns[at] = pa.array(texts, columns[at].type)
                if size_at is not None:
                    sizes = columns[size_at].to_pylist()
                    columns[size_at] = pa.array([len(t) if c else n for t, c, n in zip(texts, cuts[own], sizes, strict=True)], columns[size_at].type)
                left = pa.array([not c or int(w.sum()) < len(w) for c, w in zip(cuts[own], shard.covered[own], strict=True)], pa.bool_())
                yield pa.RecordBatch.from_arrays(columns, schema=batch.schema).filter(left)

    return docs.mapInArrow(tidied(run), docs.schema)
