"""SimHash near-duplicates by deletion-variant signatures.

A fingerprint bit is set where more than half of a text's word-shingle hashes have it. Two fingerprints
link when they differ in at most ``2 * segments - 2`` bits: cut into that few segments, one segment then
differs in one bit at most, so the two share a key made of that segment with one bit wiped out. Every
distinct fingerprint is indexed under each of its one-wildcard segment variants, equal keys meet in one
run of a sorted partition, and each meeting is verified on all 64 bits.

A run gives out a spanning forest of its verified links, never all pairs, and works in vectorised rows;
runs of more than ``PROBE`` fingerprints look up each fingerprint's whole neighbourhood in the sorted run instead,
which is linear in the run. Exact copies were folded into one fingerprint before, with map-side
combination, so a text repeated in a third of all rows costs one row in the index.

Defined results: a null or blank text has fingerprint 0, which links like any other; repeated rows are
kept; an empty table gives an empty result; further columns of the input are ignored by the fingerprint
step. A document without any near copy is its own component.

``similar_one_of_each`` goes by the similarity of shingle sets instead, which fingerprints alone do not find: two texts of similarity 0.8 differ in about ten of 64 bits.
Fingerprints and bands of min-wise hashes only propose pairs, and a pair links when the exact Jaccard similarity of its two sets is great enough. Equal sets are
folded first. Within a band, pairs are compared by sketches of a byte a hash, in memory; a few rounds, each of which lets every text try the texts most like it that are not yet in its
group, join what belongs together by as many verified pairs as there are texts, and only then are the pairs listed that still stand between groups. So a group of many
near copies costs a few rows a member, not a row a pair. In the rounds a band of more than ``RUN`` texts is dealt over several runs, in every band otherwise; when the pairs
between groups are listed, such a band is cut into blocks, and any two blocks that hold different groups are compared, so that every pair of a band is looked at.
A pair of similarity 0.8 meets in no band with a probability of 1e-4, and looks less alike than ``LIKELY`` with one of 4e-4; more similar ones more rarely.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .components import components
from .shared import Scratch, tidied

SEED = 42
#: Shingles hashed at once, so that very long texts need no more memory.
BLOCK = 1 << 16
PROBE = 50_000
#: Bands of min-wise hashes, hashes a band, and shingles hashed at once for them.
BANDS, IN_BAND, AT_ONCE = 30, 6, 1024
#: Min-wise hashes whose last byte makes a text's sketch; the share of equal bytes above which a pair is verified; texts that are compared in one run, or of each of its two blocks.
SKETCH, LIKELY, RUN = BANDS * IN_BAND, 0.7, 4096
#: Rounds in which texts try those most like them, and how many of these they try.
ROUNDS, TRIES = 3, 2
#: Pairs above which a batch is given out.
GIVEN = 1 << 18
_FACTORS = np.random.default_rng(SEED).integers(0, 1 << 64, (2, BANDS * IN_BAND), np.uint64, endpoint=False) | np.array([[1], [0]], np.uint64)


def fingerprint(text: str | None, shingle: int = 3) -> int:
    """64-bit SimHash of the lower-cased words' shingles, as an unsigned integer."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return 0
    size = min(shingle, len(words))
    total, set_bits = len(words) - size + 1, np.zeros(64, np.int64)
    for start in range(0, total, BLOCK):
        part = words[start : start + BLOCK + size - 1]
        grams = map(b" ".join, zip(*(part[i:] for i in range(size)), strict=False))
        hashes = np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(SEED)), np.uint64, len(part) - size + 1)
        set_bits += np.unpackbits(hashes.astype("<u8").view(np.uint8), bitorder="little").reshape(-1, 64).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * set_bits > total, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, *, key: str = "doc_id", text: str = "text", shingle: int = 3) -> DataFrame:
    """``key, fp``: the fingerprint of every text as a signed long. One scan, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.fromiter((fingerprint(x.as_py(), shingle) for x in batch.column(1)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], ["key", "fp"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(docs[key].alias("key"), docs[text].alias("text")).mapInArrow(tidied(run), f"key {kind}, fp long")


def hexadecimal(fp: Column) -> Column:
    """16 lower-case hex digits of a fingerprint."""
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def variants(reps: DataFrame, segments: int = 2) -> DataFrame:
    """``variant, fp, rep``: each fingerprint under all its one-wildcard segment keys."""
    width = 64 // segments
    if width * segments != 64 or width > 57:
        raise ValueError("segments must divide 64 and be 2 at least")
    keyed = reps.withColumn("at", F.explode(F.sequence(F.lit(0), F.lit(63))))
    part = F.expr(f"(shiftrightunsigned(fp, (at div {width}) * {width}) & {(1 << width) - 1}L) & ~shiftleft(1L, at % {width})")
    return keyed.select((F.shiftleft(F.col("at").cast("long"), 57) if width <= 57 and segments > 2 else F.shiftleft(F.col("at").cast("long"), 32)).bitwiseOR(part).alias("variant"), F.col("at").cast("int").alias("at"), "fp", "rep")


def _forest(fps: np.ndarray, bits: int, apart: np.ndarray | None) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the links within one run. ``apart``: link only between its two sides."""
    n, edges = len(fps), []
    if n == 2:
        return [(0, 1)] if int(fps[0] ^ fps[1]).bit_count() <= bits else []
    if n > PROBE:
        return _probed(fps, bits)
    free = np.ones(n, bool)
    for seed in range(n):
        if not free[seed]:
            continue
        free[seed] = False
        queue = [seed]
        while queue:
            i = queue.pop()
            rest = np.flatnonzero(free if apart is None else free & (apart != apart[i]))
            near = rest[np.bitwise_count(fps[rest] ^ fps[i]) <= bits]
            free[near] = False
            edges += [(i, int(j)) for j in near]
            queue += near.tolist()
    return edges


def _probed(fps: np.ndarray, bits: int) -> list[tuple[int, int]]:
    """The same for a long run: every mask of up to ``bits`` bits is looked up in the sorted run."""
    order = np.argsort(fps)
    ranked = fps[order]
    masks = np.array([sum(1 << b for b in c) for k in range(1, bits + 1) for c in combinations(range(64), k)], np.uint64)
    free, edges = np.ones(len(fps), bool), []
    for seed in range(len(fps)):
        if not free[seed]:
            continue
        free[seed] = False
        queue = [seed]
        while queue:
            i = queue.pop()
            wanted = masks ^ ranked[i]
            at = np.minimum(np.searchsorted(ranked, wanted), len(ranked) - 1)
            near = at[(ranked[at] == wanted) & free[at]]
            free[near] = False
            edges += [(int(order[i]), int(order[j])) for j in near]
            queue += near.tolist()
    return edges


def _run_links(variant: np.ndarray, at: np.ndarray, fps: np.ndarray, reps: np.ndarray, bits: int, width: int) -> Iterator[tuple[int, int]]:
    """Verified links of whole runs of equal ``variant``. Equal segments are dealt with in a segment's first variant only."""
    cuts = np.flatnonzero(np.r_[True, variant[1:] != variant[:-1], True])
    size = np.diff(cuts)
    for start, n in zip(cuts[:-1][size > 1].tolist(), size[size > 1].tolist(), strict=True):
        own, apart = fps[start : start + n], None
        if (bit := int(at[start])) % width:
            apart = (own >> np.uint64(bit)) & np.uint64(1)
            if apart.min() == apart.max():
                continue
        for i, j in _forest(own, bits, apart):
            yield int(reps[start + i]), int(reps[start + j])


def links(reps: DataFrame, *, segments: int = 2, bits: int = 2) -> DataFrame:
    """``u, v``: representatives whose fingerprints differ in at most ``bits`` bits, enough links to connect each group.

    ``reps`` holds distinct fingerprints ``fp`` with a long ``rep``. One shuffle of 64 short rows a fingerprint.
    """
    if bits > 2 * segments - 1:
        raise ValueError("too few segments for that many bits")
    width = 64 // segments

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.empty(0, np.int64), np.empty(0, np.int32), np.empty(0, np.uint64), np.empty(0, np.int64)]

        def out(parts: list[np.ndarray]) -> pa.RecordBatch:
            found = np.array(list(_run_links(*parts, bits, width)), np.int64).reshape(-1, 2)
            return pa.RecordBatch.from_arrays([pa.array(found[:, 0]), pa.array(found[:, 1])], ["u", "v"])

        waiting: list[list[np.ndarray]] = []
        for batch in batches:
            new = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            new[2] = new[2].view(np.uint64)
            whole = int(np.searchsorted(new[0], new[0][-1])) if len(new[0]) else 0
            if whole == 0:  # one run goes on
                waiting.append(new)
                continue
            yield out([np.concatenate(x) for x in zip(held, *waiting, [c[:whole] for c in new], strict=True)])
            held, waiting = [c[whole:] for c in new], []
        yield out([np.concatenate(x) for x in zip(held, *waiting, strict=True)])

    dealt = variants(reps, segments).repartition("variant").sortWithinPartitions("variant")
    return dealt.select("variant", "at", "fp", "rep").mapInArrow(tidied(run), "u long, v long")


def near_duplicates(docs: DataFrame, scratch: Scratch, *, key: str = "doc_id", text: str = "text", shingle: int = 3, segments: int = 2, bits: int = 2) -> DataFrame:
    """``key, fp, component`` of every document; the component is the smallest key reachable over links."""
    marked = scratch.table(fingerprints(docs, key=key, text=text, shingle=shingle), "fingerprints")
    reps = scratch.table(marked.groupBy("fp").agg(F.min("key").alias("rep")), "representatives")
    groups = components(links(reps, segments=segments, bits=bits), scratch)
    placed = reps.join(groups, reps["rep"] == groups["vertex"], "left").select("fp", F.coalesce("component", "rep").alias("component"))
    return marked.join(placed, "fp").select(F.col("key").alias(key), "fp", "component")


def _least_of(docs: DataFrame, groups: DataFrame, scratch: Scratch, key: str) -> DataFrame:
    # ids that go are the smaller side: their table's size decides how Spark joins them
    gone = scratch.table(groups.where(~F.col(key).eqNullSafe(F.col("component"))).select(key).distinct(), "gone")
    left = docs.join(gone, key, "left_anti")
    repeated = groups.groupBy(key).count().where((F.col("count") > 1) & F.col(key).isNotNull()).limit(1).count()
    return (left.dropDuplicates([key]) if repeated else left).select(*docs.columns)


def one_of_each(docs: DataFrame, scratch: Scratch, *, key: str = "doc_id", text: str = "text", shingle: int = 3, segments: int = 2, bits: int = 2) -> DataFrame:
    """The rows, with all their columns, of each group's document with the smallest key; a key that stands in several rows stays once."""
    groups = scratch.table(near_duplicates(docs, scratch, key=key, text=text, shingle=shingle, segments=segments, bits=bits), "groups")
    return _least_of(docs, groups, scratch, key)


def shingle_set(text: str | None, shingle: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the lower-cased words' shingles; a shorter text is one shingle, a blank one none."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    size = min(shingle, len(words))
    if not size:
        return np.empty(0, np.uint64)
    grams = map(b" ".join, zip(*(words[i:] for i in range(size)), strict=False))
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(SEED)), np.uint64, len(words) - size + 1))


def min_wise(hashes: np.ndarray) -> np.ndarray:
    """The least of all hashes under each of the permutations."""
    least = np.full(BANDS * IN_BAND, ~np.uint64(0))
    for start in range(0, len(hashes), AT_ONCE):
        least = np.minimum(least, (hashes[start : start + AT_ONCE, None] * _FACTORS[0] + _FACTORS[1]).min(axis=0))
    return least


def band_keys(least: np.ndarray) -> list[int]:
    """One signed key a band of min-wise hashes."""
    rows = least.reshape(BANDS, IN_BAND)
    return np.array([xxhash.xxh64_intdigest(row.tobytes(), k) for k, row in enumerate(rows)], np.uint64).view(np.int64).tolist()


def sketch(least: np.ndarray) -> bytes:
    return least[:SKETCH].astype(np.uint8).tobytes()


def _sketches(docs: DataFrame, key: str, text: str, shingle: int) -> DataFrame:
    """``key, own, n, fp, bands, sketch``: name and size of every text's shingle set, its fingerprint, band keys (none of an empty set) and sketch. One scan, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own, n, fps, bands, sketches = [], [], [], [], []
            for content in batch.column(1):
                t = content.as_py()
                x = shingle_set(t, shingle)
                least = min_wise(x)
                own.append(xxhash.xxh3_128_digest(x.tobytes()))
                n.append(len(x))
                fps.append(fingerprint(t, shingle))
                bands.append(band_keys(least) if len(x) else [])
                sketches.append(sketch(least))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(own, pa.binary()), pa.array(n, pa.int32()), pa.array(np.array(fps, np.uint64).view(np.int64)), pa.array(bands, pa.list_(pa.int64())), pa.array(sketches, pa.binary())], ["key", "own", "n", "fp", "bands", "sketch"])

    kind = docs.schema[key].dataType.simpleString()
    return docs.select(docs[key].alias("key"), docs[text].alias("text")).mapInArrow(tidied(run), f"key {kind}, own binary, n int, fp long, bands array<long>, sketch binary")


def _foreign(comps: np.ndarray, sketches: np.ndarray, tries: int | None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, likeness) of likely pairs of different groups in one run: the ``tries`` most alike of each i, or all of them."""
    k = len(comps)
    step = max(1, (1 << 25) // (k * SKETCH))
    for start in range(0, k, step):
        rows = slice(start, min(k, start + step))
        alike = (sketches[rows, None] == sketches[None]).sum(axis=2, dtype=np.int16)
        alike[comps[rows, None] == comps[None] if tries else comps[rows, None] >= comps[None]] = -1
        if tries and k > tries:
            top = np.argpartition(-alike, tries - 1, axis=1)[:, :tries]
            i, j = np.repeat(np.arange(len(top)), tries), top.ravel()
        else:
            i, j = np.nonzero(alike >= LIKELY * SKETCH)
        like = alike[i, j]
        keep = like >= LIKELY * SKETCH
        yield i[keep] + start, j[keep], like[keep]


def _between(comps: np.ndarray, sketches: np.ndarray, first: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, likeness) of all likely pairs of different groups between the ``first`` members of a run and the others."""
    step = max(1, (1 << 25) // ((len(comps) - first) * SKETCH))
    for start in range(0, first, step):
        rows = slice(start, min(first, start + step))
        alike = (sketches[rows, None] == sketches[None, first:]).sum(axis=2, dtype=np.int16)
        i, j = np.nonzero((alike >= LIKELY * SKETCH) & (comps[rows, None] != comps[None, first:]))
        yield i + start, j + first, alike[i, j]


def _likely(members: DataFrame, tries: int | None) -> DataFrame:
    """``u, v, like``: likely pairs of different groups among the ``members`` (``band, salt, rep, c, sketch, at, keys, side``) of each run, or between its two sides, if it has two.

    ``keys`` names the runs that a text is in, band by band (0 where it is in none), ``at`` is the run's own place among them: a pair is given out in the first run that it meets in only.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            table = pa.Table.from_batches(held)
            band, salt, rep, comp = (table.column(c).to_numpy() for c in range(4))
            marks = np.frombuffer(b"".join(table.column(4).to_pylist()), np.uint8).reshape(-1, SKETCH)
            place, keys = table.column(5).to_numpy(), table.column(6).combine_chunks().flatten().to_numpy().reshape(-1, BANDS)
            side = table.column(7).to_numpy()
            cuts = np.flatnonzero(np.r_[True, (band[1:] != band[:-1]) | (salt[1:] != salt[:-1]), True])
            size = np.diff(cuts)
            two = cuts[:-1][size == 2]
            alike = (marks[two] == marks[two + 1]).sum(axis=1)
            fine = (alike >= LIKELY * SKETCH) & (comp[two] != comp[two + 1])
            found = []

            def add(i: np.ndarray, j: np.ndarray, like: np.ndarray) -> None:
                first = ((keys[i] == keys[j]) & (keys[i] != 0)).argmax(axis=1) == place[i]
                found.append((rep[i[first]], rep[j[first]], like[first]))

            def given() -> pa.RecordBatch:
                u, v, like = (np.concatenate(x) for x in zip(*found, strict=True))
                found.clear()
                return pa.RecordBatch.from_arrays([pa.array(u.astype(np.int64)), pa.array(v.astype(np.int64)), pa.array(like.astype(np.int32))], ["u", "v", "like"])

            add(two[fine], two[fine] + 1, alike[fine])
            for start, n in zip(cuts[:-1][size > 2].tolist(), size[size > 2].tolist(), strict=True):
                own = slice(start, start + n)
                other = int(side[own].sum())
                for i, j, like in _between(comp[own], marks[own], n - other) if other else _foreign(comp[own], marks[own], tries):
                    add(i + start, j + start, like)
                    if sum(len(x[0]) for x in found) > GIVEN:
                        yield given()
            if found:
                yield given()

        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            ends = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            new = np.flatnonzero((ends[0] != ends[0][-1]) | (ends[1] != ends[1][-1]))
            whole = int(new[-1]) + 1 if len(new) else 0
            if whole:
                yield from out([*held, batch.slice(0, whole)])
                held = []
            held.append(batch.slice(whole))
        if held:
            yield from out(held)

    # runs get a name that nothing before was dealt by: a repartition, or a sort, by the columns of a join before it is left out, and that join may then
    # turn into one that keeps neither
    named = members.select("band", "salt", "rep", "c", "sketch", "at", "keys", "side", F.xxhash64("salt", "band").alias("run"))
    dealt = named.repartition("run").sortWithinPartitions("run", "band", "salt", "side")
    return dealt.mapInArrow(tidied(run), "u long, v long, like int")


def _across(placed: DataFrame, known: DataFrame, scratch: Scratch) -> DataFrame:
    """Members of runs, as ``_likely`` takes them, in which all pairs of different groups of the bands in ``placed`` (``band, rep, at, c``) meet: runs of two blocks of a band.

    A group of more than half a run has blocks of its own, two of which need not be compared; smaller groups share blocks, which are also compared in themselves.
    """
    sizes = placed.groupBy("band", "c").agg(F.count("*").alias("n"))
    own = F.col("n") > RUN // 2
    rest = sizes.where(~own).groupBy("band").agg(F.ceil(F.sum("n") / RUN).alias("rest"))
    top = F.when(own, F.col("c"))
    part = F.when(own, F.pmod(F.xxhash64("rep"), F.ceil(F.col("n") / RUN))).otherwise(F.pmod(F.xxhash64("c"), F.col("rest")))
    named = placed.join(sizes, ["band", "c"]).join(rest, "band", "left").select("band", "rep", "at", "c", top.alias("top"), part.alias("part"))
    named = scratch.table(named.withColumn("block", F.xxhash64("band", F.col("top").isNull(), F.coalesce("top", F.lit(0)), "part")), "blocks")
    blocks = named.select("band", "block", "top").distinct()
    one, two = (blocks.select("band", *[F.col(c).alias(f"{c}{k}") for c in ("block", "top")]) for k in (1, 2))
    met = one.join(two, "band").where("block1 < block2 and not coalesce(top1 = top2, false) or block1 = block2 and top1 is null")
    sides = F.when(F.col("block1") == F.col("block2"), F.array(F.lit(0))).otherwise(F.array(F.lit(0), F.lit(1)))
    met = met.select("block1", "block2", F.explode(sides).alias("side")).withColumn("block", F.when(F.col("side") == 0, F.col("block1")).otherwise(F.col("block2")))
    rows = named.join(met, "block").join(known.select("rep", "sketch", F.col("bands").alias("keys")), "rep")
    return rows.select(F.col("block1").alias("band"), F.col("block2").alias("salt"), "rep", "c", "sketch", "at", "keys", "side")


def _verified(pairs: DataFrame, docs: DataFrame, scratch: Scratch, name: str, key: str, text: str, shingle: int, similarity: float) -> DataFrame:
    """The pairs ``u, v`` whose shingle sets are as similar as asked. Only texts that stand in a pair are read anew."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_set(t, shingle).view(np.int64) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.list_(pa.int64()))], ["key", "s"])

    pairs = scratch.table(pairs, f"{name}-pairs")
    wanted = pairs.select(F.col("u").alias("key")).union(pairs.select("v")).distinct()
    rows = docs.select(docs[key].cast("long").alias("key"), docs[text].alias("text")).join(wanted, "key", "left_semi")
    sets = scratch.table(rows.mapInArrow(tidied(run), "key long, s array<long>"), f"{name}-sets")
    both = pairs.join(sets.select(F.col("key").alias("u"), F.col("s").alias("a")), "u").join(sets.select(F.col("key").alias("v"), F.col("s").alias("b")), "v")
    shared = both.select("u", "v", F.size(F.array_intersect("a", "b")).alias("k"), (F.size("a") + F.size("b")).alias("n"))
    return scratch.table(shared.where(F.col("k") >= F.lit(similarity) * (F.col("n") - F.col("k"))).select("u", "v").distinct(), f"{name}-links")


def similar_groups(docs: DataFrame, scratch: Scratch, *, key: str = "doc_id", text: str = "text", shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """``key, component`` of every document; the component is the smallest key reachable over pairs of that similarity."""
    marked = scratch.table(_sketches(docs, key, text, shingle), "sketches")
    reps = scratch.table(marked.groupBy("own").agg(F.min("key").alias("rep"), F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("bands").alias("bands"), F.first("sketch").alias("sketch")), "sets")
    known = reps.where(F.col("rep").isNotNull() & (F.col("n") > 0))
    fps = scratch.table(known.groupBy("fp").agg(F.min("rep").alias("rep")), "fingerprints")
    same = known.select("fp", F.col("rep").alias("v")).join(fps.withColumnRenamed("rep", "u"), "fp").select("u", "v")
    order = [F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")]

    def verified(pairs: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
        tried = scratch.table(pairs.where("u <> v").select(*order).distinct(), f"{name}-tried")
        return tried, _verified(tried, docs, scratch, name, key, text, shingle, similarity)

    tried, linked = verified(same.union(links(fps)), "fingerprint")
    # only members of bands of two at least go on, and only they take their sketch along
    bands = known.select("rep", F.posexplode("bands").alias("at", "band"))
    runs = bands.groupBy("band").agg(F.count("*").alias("k")).where("k > 1").select("band", F.ceil(F.col("k") / RUN).alias("runs"))
    bands = scratch.table(bands.join(runs, "band").select("band", F.pmod(F.xxhash64("rep", "band"), "runs").alias("salt"), "rep", "at"), "bands")
    wide = scratch.table(bands.groupBy("band").agg(F.min("salt").alias("x"), F.max("salt").alias("y")).where("x <> y").select("band"), "wide-bands")
    any_wide = wide.limit(1).count() > 0
    own = bands.groupBy("rep").agg(F.map_from_entries(F.collect_list(F.struct("at", F.xxhash64("band", "salt").alias("key")))).alias("m"))
    keys = F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda k: F.coalesce(F.element_at("m", k), F.lit(0)))
    own = own.select("rep", keys.alias("keys")).join(known.select("rep", "sketch"), "rep")
    bands = scratch.table(bands.join(own, "rep"), "banded")
    rounds = [*(TRIES * (k + 1) for k in range(ROUNDS)), None]
    while rounds:
        tries = rounds.pop(0)
        groups = scratch.table(components(linked, scratch), f"groups-{len(rounds)}")
        placed = bands.join(groups, bands["rep"] == groups["vertex"], "left").select("band", "salt", "rep", "sketch", "at", "keys", F.coalesce("component", "rep").alias("c"), F.lit(0).alias("side"))
        mixed = placed.groupBy("band", "salt").agg(F.min("c").alias("x"), F.max("c").alias("y")).where("x <> y").select("band", "salt")
        found = _likely(placed.join(mixed, ["band", "salt"], "left_semi"), tries)
        if any_wide and not tries:
            rest = scratch.table(placed.join(wide, "band", "left_semi").select("band", "rep", "at", "c"), "wide")
            mixed = rest.groupBy("band").agg(F.min("c").alias("x"), F.max("c").alias("y")).where("x <> y").select("band")
            found = found.union(_likely(_across(rest.join(mixed, "band", "left_semi"), known, scratch), None))
        best = found.groupBy(F.col("u").alias("one"), F.col("v").alias("other")).agg(F.max("like").alias("like"))
        known_pairs = tried.withColumnsRenamed({"u": "a", "v": "b"})
        best = best.join(known_pairs, (F.least("one", "other") == F.col("a")) & (F.greatest("one", "other") == F.col("b")), "left_anti")
        if tries:
            rank = F.row_number().over(Window.partitionBy("one").orderBy(F.desc("like"), "other"))
            best = best.withColumn("r", rank).where(F.col("r") <= TRIES)
        more, new = verified(best.select(F.col("one").alias("u"), F.col("other").alias("v")), f"round-{len(rounds)}")
        if not more.limit(1).count():
            rounds = rounds[-1:] if tries else []  # nothing left to try by likeness: list the rest
        tried, linked = tried.union(more), linked.union(new)
    groups = scratch.table(components(linked, scratch), "all-groups")
    named = reps.join(groups, reps["rep"] == groups["vertex"], "left").select("own", F.coalesce("component", "rep").alias("component"))
    return marked.select("key", "own").join(named, "own").select(F.col("key").alias(key), "component")


def similar_one_of_each(docs: DataFrame, scratch: Scratch, *, key: str = "doc_id", text: str = "text", shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of each group's document with the smallest key, as ``one_of_each`` gives them, grouped by similarity."""
    return _least_of(docs, scratch.table(similar_groups(docs, scratch, key=key, text=text, shingle=shingle, similarity=similarity), "groups"), scratch, key)
