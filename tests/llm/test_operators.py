"""Each operator against a brute-force version, an exact round trip or held-out labels, and on odd inputs."""

import random
import re
import zipfile
import zlib
from collections import Counter

import numpy as np
from catchment import _tokenizer_assets
import pytest
import xxhash
from tokenizers import Tokenizer

from catchment.llm import components, decontamination, fm_index, language_id, nearest_vectors, packing, quality, registry, shared, simhash, site_style, token_counts, warc

SMALL = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long, key string, score double"
ODD = [
    (1, None, None, None, None, "a", 0.0), (2, "", "en", "s", 0, "b", 1.0), (3, "The same text again and again.", "en", "s", 30, "c", None), (4, "The same text again and again.", "en", "t", 30, None, None),
    (5, "x " * 120_000 + "<|endoftext|>", "en", "s", 240_013, "d", 0.5), (6, "  \n\t ", "fr", None, 5, "e", 0.5), (3, "The same text again and again.", "en", "s", 30, "c", None), (7, "Été — ñandú ß 　 ﬁn\x85", "fr", "s", 9, "f", 0.1),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def rows(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text", "lang", "source").collect()


def scratch(spark):
    return shared.Scratch(spark, "test")


def library(name):
    return Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))


def test_token_counts(spark, odd, empty):
    coder = library("byte_bpe_50k")
    got = token_counts.count_tokens(odd).collect()
    assert sorted((r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in got) == sorted(
        (i, len((t or "").encode()), n := len(coder.encode(t or "", add_special_tokens=False).ids), n > 512) for i, t, *_ in ODD
    )
    assert token_counts.count_tokens(empty).count() == 0


def test_token_pieces_keep_counts():
    coder, rng = library("byte_bpe_50k"), random.Random(1)
    texts = ["".join(rng.choice("ab é ñ\t\n 12,'s.<|endoftext|>€“”…中　") for _ in range(400)) for _ in range(200)]
    for size in (1, 7, 64):
        assert all("".join(token_counts.pieces(t, size)) == t for t in texts)
        assert [sum(token_counts.lengths(token_counts.pieces(t, size), "byte_bpe_50k")) for t in texts] == [len(coder.encode(t, add_special_tokens=False).ids) for t in texts]


def test_token_counts_of_long_runs():
    coder, rng = library("byte_bpe_50k"), random.Random(2)
    bits = ["a", "b ", "é", " ", " " * 300, "\n" * 260, "\t " * 150, "12", "'s", ".", "<|endoftext|>", "€", "中", "　", "\xa0", "\x1c", "\x85", "\x0b"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 12))) for _ in range(500)]
    texts += [" " * 2_000_000, "\n " * 1_000_000, "a" * 1_000_000, "x" + " " * 1_000_000 + "y"]
    assert token_counts.batch_lengths(texts, "byte_bpe_50k") == ([len(t.encode()) for t in texts], [len(coder.encode(t, add_special_tokens=False).ids) for t in texts])


def test_token_counts_of_the_table(spark):
    coder = library("byte_bpe_50k")
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").collect()}
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in registry.op3_token_counts(spark, "/root/testdata/sf0.01").collect()}
    counts = {i: len(coder.encode(t, add_special_tokens=False).ids) for i, t in texts.items()}
    assert got == {i: (len(t.encode()), counts[i], counts[i] > 512) for i, t in texts.items()}


def test_language_held_out(spark, odd, empty):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    held = shared.crc_mod(docs["doc_id"], 5) == 0
    model = language_id.fit(docs, ~held)
    got = registry.op4_language_id(spark, "/root/testdata/sf0.01").join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert len(got) == 1000 and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    assert np.mean([r.lang_pred == r.lang for r in got if r.held_out and r.lang]) > 0.95
    assert all(0 <= r.score <= 1 for r in got) and 0 < sum(r.rejected for r in got) < 30
    found = {r.doc_id: r for r in language_id.identify(odd, model).collect()}
    assert [found[i].lang_pred for i in (1, 2, 6)] == ["und"] * 3 and found[1].rejected
    assert language_id.identify(empty, model).count() == 0
    assert {r.lang_pred for r in language_id.identify(odd, language_id.fit(empty, shared.crc_mod(empty["doc_id"], 5) != 0)).collect()} == {"und"}
    assert language_id.accepted(odd, model).columns == odd.columns


def test_language_is_that_of_the_smallest_encoding(spark):
    """The query's predictions against zstandard used plainly, level by level."""
    import zstandard

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    model = language_id.fit(docs, docs["doc_id"] >= 0)
    texts = {r.doc_id: r.text or "" for r in docs.collect()}

    def plain(text):
        if not any(c.isalpha() for c in text):
            return "und"
        raw = " ".join("".join(c if c.isalpha() or ord(c) > 127 else " " for c in text.lower()).split(" ")).split(" ")
        raw = (" ".join(w for w in raw if w) + " ").encode()
        for level in (3, 9):
            sizes = []
            for _, content in model.langs:
                coder = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_content_size=False, write_checksum=False, write_dict_id=False)
                sizes.append(sum(len(coder.compress(raw[i : i + 8192])) for i in range(0, len(raw), 8192)))
            if sorted(sizes)[1] - min(sizes) >= 24:
                break
        return model.langs[sizes.index(min(sizes))][0]

    got = {r.doc_id: r.lang_pred for r in language_id.identify(docs, model).collect()}
    differ = [i for i in texts if got[i] != plain(texts[i])]
    assert len(differ) <= 2  # a prepared dictionary may place a few bytes otherwise where a text is near a tie


def test_language_of_long_samples_and_cut():
    assert [(c, len(d)) for c, d in language_id.dictionaries([("a", "x" * 90), ("a", "x" * 90), ("b", "y " * 50)], ["a", "b"], 60)] == [("a", 61), ("b", 61)]
    share, right = np.array([0.5, 0.4, 0.3, 0.2, 0.1]), np.array([True, True, True, False, True])
    assert language_id.cut_of(share, right, 0.0, 1.0) == 0.3 and language_id.cut_of(share, right, 0.2, 1.0) == 0.1
    assert language_id.cut_of(share, right, 0.0, 0.0) == 0.1
    assert language_id.rejected("en", 0.0, 0.0) and language_id.rejected("en", 0.01, 0.02) and not language_id.rejected("en", 0.02, 0.02)


def test_quality_held_out(spark, odd, empty):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    held = shared.crc_mod(labels["doc_id"], 3) == 1
    model = quality.fit(docs, labels, ~held, scratch(spark))
    got = quality.score(docs, model).join(labels.where(held), "doc_id").collect()
    assert np.mean([r.predicted == r.quality for r in got]) > 0.93
    again = quality.score(odd, model).collect()
    assert len(again) == len(ODD) and all(0 <= r.score <= 1 for r in again)
    assert quality.fit(empty, labels.limit(0), ~held, scratch(spark)) == 0.5
    assert quality.score(empty, model).count() == 0
    assert quality.accepted(odd, model, cut=0.0).collect() == odd.collect()


def test_quality_equals_a_plain_fit(spark):
    """Weights and steps against normal equations over all rows at once and a quadratic-time isotonic fit; the query against the model."""
    docs, labels = (spark.read.parquet(f"{SMALL}/{t}.parquet") for t in ("documents", "labels"))
    model = quality.fit(docs, labels, shared.crc_mod(labels["doc_id"], 3) != 1, scratch(spark))
    texts = {r.doc_id: r.text for r in docs.collect()}
    fold = labels.selectExpr("doc_id", "quality", "int(pmod(xxhash64(doc_id, 21), 4)) as fold").collect()
    known = [(r.doc_id, r.quality, r.fold) for r in fold if r.doc_id in texts and r.quality in (0, 1) and zlib.crc32(str(r.doc_id).encode()) % 3 != 1]
    x, y, f = np.array([quality.statistics(texts[i]) for i, _, _ in known]), np.array([q for _, q, _ in known], float), np.array([k for *_, k in known])
    scale = x.std(axis=0)
    scale[scale < 1e-5] = 1.0
    assert np.allclose(model.mean, x.mean(axis=0)) and np.allclose(model.scale, scale, atol=1e-6)
    z = np.clip((x - x.mean(axis=0)) / model.scale, -8, 8)
    a = np.c_[np.sqrt(2 / 256) * np.cos(z @ model.waves + model.shift), z, np.ones(len(z))]
    t = a[f > 0]
    weight = np.linalg.solve(t.T @ t + np.diag([1.0] * (a.shape[1] - 1) + [1e-9]), t.T @ y[f > 0])
    assert np.allclose(a @ weight, model.raw(x), atol=1e-6)
    raw, want = model.raw(x)[f == 0], y[f == 0]
    order = np.lexsort((want, raw))
    best = [max(min(want[order][i : j + 1].mean() for j in range(k, len(order))) for i in range(k + 1)) for k in range(len(order))]  # the max-min form
    assert np.allclose(np.unique(np.round(best, 9)), np.round(model.steps[1], 9))
    got = {r.doc_id: (r.held_out, r.score, r.predicted) for r in registry.op7_quality(spark, SMALL).collect()}
    assert got == {i: (zlib.crc32(str(i).encode()) % 3 == 1, pytest.approx(float(quality.scores([t], model)[0]), abs=1e-9), int(quality.scores([t], model)[0] >= 0.5)) for i, t in texts.items()}


def test_isotonic_is_monotone():
    rng = np.random.default_rng(0)
    s = rng.normal(size=300)
    at, value = quality.isotonic(s, (s + rng.normal(size=300) > 0).astype(float))
    assert (np.diff(value) > 0).all() and (np.diff(at) > 0).all()


def brute_fingerprint(text):
    words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().lower())
    grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(fps):
    parent = list(range(len(fps)))

    def top(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 2:
                a, b = sorted((top(i), top(j)))
                parent[b] = a
    return [top(i) for i in range(len(fps))]


def test_simhash(spark, rows, odd, empty):
    rows = sorted(rows, key=lambda r: r.doc_id)
    fps = [brute_fingerprint(r.text) for r in rows]
    want = {r.doc_id: (f"{f:016x}", rows[c].doc_id) for r, f, c in zip(rows, fps, brute_components(fps), strict=True)}
    assert {r.doc_id: (r.fingerprint, r.component_id) for r in registry.op8_simhash(spark, SMALL).collect()} == want
    got = {r.doc_id: (r.fp, r.component) for r in simhash.near_duplicates(odd, scratch(spark)).collect()}
    assert got[1] == got[2] == got[6] == (0, 1) and got[4][1] == 3
    assert simhash.near_duplicates(empty, scratch(spark)).count() == 0
    left = simhash.one_of_each(odd, scratch(spark))
    assert sorted(r.doc_id for r in left.collect()) == [1, 3, 5, 7] and left.columns == odd.columns


@pytest.mark.parametrize("probe", [50_000, 3])
def test_simhash_links_in_large_runs(spark, monkeypatch, probe):
    monkeypatch.setattr(simhash, "PROBE", probe)
    rng = random.Random(4)
    fps = sorted({rng.getrandbits(64) for _ in range(50)} | {0xFF << 8 ^ 1 << rng.randrange(64) ^ 1 << rng.randrange(64) for _ in range(200)})
    table = [np.array(x) for x in zip(*[(v, i) for i, v in enumerate(fps)], strict=True)]
    reps = spark.createDataFrame([(int(np.uint64(f).astype(np.int64)), i) for i, f in enumerate(fps)], "fp long, rep long")
    found = {r.vertex: r.component for r in components.components(simhash.links(reps), scratch(spark)).collect()}
    assert [found.get(i, i) for i in range(len(fps))] == brute_components(fps) and len(table[0]) == len(fps)
    assert simhash._forest(np.array(fps, np.uint64), 2, None)


def test_components_of_a_chain(spark):
    pairs = spark.createDataFrame([(i, i + 1) for i in range(1, 40)] + [(100, 101), (5, 5), (None, 3)], "u long, v long")
    got = {r.vertex: r.component for r in components.components(pairs, scratch(spark)).collect()}
    assert got == {i: 1 for i in range(1, 41)} | {100: 100, 101: 100}


def brute_hits(texts, items, window):
    fold = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(fold))
    grams = {}
    for i, t in items:
        w = split(t)
        n = min(window, len(w))
        for a in range(len(w) - n + 1 if n else 0):
            grams.setdefault(tuple(w[a : a + n]), set()).add(i)
    out = []
    for t in texts:
        w, hit, found = split(t), set(), set()
        for n in {len(g) for g in grams}:
            for a in range(len(w) - n + 1):
                if own := grams.get(tuple(w[a : a + n])):
                    hit |= set(range(a, a + n))
                    found |= own
        out.append((len(w), len(hit), sorted(found)))
    return out


def test_decontamination_against_brute_force():
    rng = random.Random(3)
    for _ in range(60):
        letters = ["a", "b", "é", "Q1", "d"][: rng.randint(2, 5)]
        texts = [" ".join(rng.choice([*letters, "zz"]) for _ in range(rng.randint(0, 60))) for _ in range(rng.randint(1, 9))]
        items = [(str(i), " ".join(rng.choice(letters) for _ in range(rng.randint(0, 9)))) for i in range(rng.randint(0, 6))]
        covered, at, found = decontamination.occurrences([decontamination.words(t) for t in texts], decontamination.phrases(items, 5))
        got = [(int(b - a), int(covered[a:b].sum()), sorted(f)) for a, b, f in zip(at[:-1], at[1:], found, strict=True)]
        assert got == brute_hits(texts, items, 5)


def test_decontamination_in_blocks_and_text(spark, odd, empty):
    items = spark.createDataFrame([(i, f"{w} text again and again") for i, w in enumerate(("same", "other", "third"))] + [(9, None), (8, "ß")], "item_id int, text string")
    got = {}
    for block_bytes in (1 << 20, 20):
        rows = decontamination.contaminated(odd, items, window=3, block_bytes=block_bytes).collect()
        got[block_bytes] = sorted((r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, [tuple(s) for s in r.spans]) for r in rows)
    assert got[20] == got[1 << 20]
    assert [(r[0], r[2]) for r in got[20] if r[2]] == [(3, 5), (3, 5), (4, 5), (7, 1)]
    left = {r.doc_id: r for r in decontamination.decontaminated(odd, items, window=3).collect()}
    assert left[3].text == "The ." and left[3].n_chars == 5 and left[5].n_chars == 240_013 and left[1].text is None
    assert decontamination.contaminated(empty, items).count() == 0 and decontamination.contaminated(odd, items.limit(0)).where("contaminated").count() == 0


def test_fm_index_ranks():
    rng = np.random.default_rng(2)
    s = rng.integers(0, 9, 300)
    matrix = fm_index.WaveletMatrix(s, 4)
    upto = rng.integers(0, 301, 200)
    symbol = rng.integers(0, 9, 200)
    assert matrix.rank(symbol, upto).tolist() == [int((s[:n] == c).sum()) for c, n in zip(symbol, upto, strict=True)]


def check_packing(frame, texts, window):
    """Every id of every row in exactly one piece, sequences gapless, padding none; repeated rows are told apart by nothing but their number."""
    coder = library("word_bpe_49k")
    ids = {i: coder.encode(t or "", add_special_tokens=False).ids + [2] for i, t in texts}
    rows = Counter(i for i, _ in texts)
    covered, fill = {i: Counter() for i in rows}, {}
    for r in frame.collect():
        assert r.doc_tokens == len(ids[r.doc_id]) and r.length > 0
        assert r.ids_crc32 == zlib.crc32(np.array(ids[r.doc_id][r.start : r.start + r.length], "<u4").tobytes())
        covered[r.doc_id].update(range(r.start, r.start + r.length))
        fill.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert all(covered[i] == Counter({k: rows[i] for k in range(len(ids[i]))}) for i in rows)
    sizes = []
    for parts in fill.values():
        end = 0
        for offset, length in sorted(parts):
            assert offset == end
            end += length
        sizes.append(end)
    assert sorted(fill) == list(range(len(fill))) and all(n == window or n & (n - 1) == 0 for n in sizes) and sum(n != window for n in sizes) < 13


def test_packing_is_exact(spark, rows, odd, empty, monkeypatch):
    check_packing(registry.op9_packing(spark, SMALL), [(r.doc_id, r.text) for r in rows], 4096)
    texts = [r[:2] for r in ODD]
    check_packing(packing.pack(odd, scratch(spark), window=64), texts, 64)
    check_packing(packing.pack(odd, scratch(spark), window=64, weights={"s": 3.0, "t": 1.0, "absent": 2.0}), texts, 64)
    monkeypatch.setattr(packing, "BROADCAST_ROWS", 0)
    check_packing(packing.pack(odd, scratch(spark), source="doc_id", window=50, weights={"5": 1.0}), texts, 50)
    assert packing.pack(empty, scratch(spark)).count() == 0 and packing.pack(empty, scratch(spark), weights={"s": 1.0}).count() == 0


def test_packing_follows_weights():
    totals, window = [1000, 500, 20], 50
    layout = packing.Layout(packing.Weighted(totals, [1.0, 3.0, 0.5]), 0, window)
    cells, mix = set(), Counter()
    for queue, n in enumerate(totals):
        for _, length, seq, offset in layout.pieces(layout.weighted.shares(queue, 0, n)):
            mix[seq, queue] += length
            new = {(seq, offset + k) for k in range(length)}
            assert not cells & new
            cells |= new
    assert len(cells) == sum(totals)
    for seq in range(3):  # while no queue is dry, every window has its shares to one token
        assert abs(mix[seq, 0] - window / 4.5) <= 1 and abs(mix[seq, 1] - window * 3 / 4.5) <= 1


def test_packing_follows_shares_of_many_sources(spark):
    """Every window of the registered mixture has each source's share of all tokens: what it has taken by any window is right to one token."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    found = packing.pack(docs, scratch(spark)).groupBy("sequence_id", "queue").agg({"length": "sum"}).collect()
    by_window, by_queue = Counter(), Counter()
    for seq, queue, n in found:
        by_window[seq] += n
        by_queue[queue] += n
    total = sum(by_queue.values())
    assert len(by_queue) > 1 and all(abs(n - 4096 * by_queue[queue] / total) < 2 for seq, queue, n in found if by_window[seq] == 4096)
    with pytest.raises(ValueError):
        packing.Weighted([1], [0.0])


def test_nearest_vectors(spark):
    table = spark.read.parquet(f"{SMALL}/embeddings.parquet")
    rows = table.collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    got = {}
    for r in registry.op1_nearest_vectors(spark, SMALL).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    hits = []
    for q in np.flatnonzero(ids % 20 == 0):
        s = x @ x[q]
        s[q] = -np.inf
        mine = sorted(got[ids[q]])
        assert [m[0] for m in mine] == list(range(1, 21)) and np.allclose([m[2] for m in mine], [s[ids == m[1]][0] for m in mine])
        hits.append(len({m[1] for m in mine} & set(ids[np.argsort(-s, kind="stable")[:20]].tolist())) / 20)
    assert np.mean(hits) >= 0.9


def test_nearest_vectors_odd(spark):
    data = [(0, [1.0, 0.0]), (1, [2.0, 1.0]), (2, [2.0, 1.0]), (20, [0.0, 1.0]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [1.0]), (40, [0.0, 0.0])]
    table = spark.createDataFrame(data, "vec_id long, embedding array<float>")
    got = nearest_vectors.search(table, table["vec_id"] % 20 == 0, scratch(spark), shard_rows=2, block_rows=1).orderBy("query_id", "rank").collect()
    assert [(r.query_id, r.rank, r.vec_id, r.score) for r in got] == [(0, 1, 1, 2.0), (0, 2, 2, 2.0), (0, 3, 20, 0.0), (20, 1, 1, 1.0), (20, 2, 2, 1.0), (20, 3, 0, 0.0)]
    assert nearest_vectors.search(table.limit(0), table["vec_id"] % 20 == 0, scratch(spark)).count() == 0
    twice = spark.createDataFrame([(0, [1.0, 0.0]), (0, [1.0, 0.0]), (0, [3.0, 0.0]), (1, [2.0, 0.0])], "vec_id long, embedding array<double>")
    found = nearest_vectors.search(twice, twice["vec_id"] == 0, scratch(spark), shard_rows=1).orderBy("rank").collect()
    assert [(r.vec_id, r.score) for r in found] == [(0, 3.0), (1, 2.0), (0, 1.0)]  # its own row is left out, the others of its id are not


def test_nearest_vectors_over_shards(spark):
    """Recall against brute force with every query sent past several shards in blocks."""
    table = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet").select("vec_id", "embedding")
    rows = table.collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    got = {}
    for r in nearest_vectors.search(table, table["vec_id"] % 20 == 0, scratch(spark), shard_rows=300, block_rows=16).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    hits = []
    for q in np.flatnonzero(ids % 20 == 0):
        s = x @ x[q]
        s[q] = -np.inf
        hits.append(len(got[ids[q]] & set(ids[np.argsort(-s, kind="stable")[:20]].tolist())) / 20)
    assert len(got) == len(hits) and np.mean(hits) >= 0.9


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body><nav><ul><li>Menu</ul></nav><!-- ad --><div class="ad">Buy</div>
<article><h1>Head &amp; line</h1><p><b>One&nbsp;<i>two</i>
 three<br><p>Next<table><tr><td>a<td>b</table><aside>Side</aside><div class="share-bar social">Share</div></article><section id="comments"><p>I agree</section><footer>&copy; us</footer>"""


def test_main_text_of_a_page():
    assert site_style.main_text(site_style.parse(PAGE), {}, 0.35) == "Head & line\nOne two three\nNext\na b"
    framed = site_style.parse('<form><div class="has-sidebar"><article>Text</article></div><div class="sidebar">Side</div></form><form>Search</form>')
    assert site_style.main_text(framed, {}, 0.35) == "Text"
    for odd in ("", "<", "<p", "<!--", "</p></div>", "<b>" * 3000 + "x", '<a href="x>y', "<script>", "a &#xZZ; &bogus; &lt;"):
        assert isinstance(site_style.main_text(site_style.parse(odd), {}, 0.35), str)


def test_ambiguous_names_in_an_article():
    page = '<article><header><h1>Title</h1></header><p>One.</p><div class="social history">A history of social clubs.</div><p class="skip-line">The next block goes on.</p><div class="social"><a href="/s">Tell a friend about this</a></div><div class="teaser">More</div></article>'
    assert site_style.main_text(site_style.parse(page), {}, 0.35) == "Title\nOne.\nA history of social clubs.\nThe next block goes on."


def test_hostile_markup_takes_linear_time():
    import time

    began = time.time()
    for part in ("<a ", '<a ">', "<a '\">", "<", "<!--", "<b", "</x>", "<p>x", "<article>", "<ul><li>"):
        site_style.main_text(site_style.parse(part * (1_000_000 // len(part) // (20 if "li" in part or part in ("<p>x", "<article>") else 1))), {}, 0.35)
    for odd in ("<b>" * 20_000 + "</x>" * 20_000, "<b>" * 20_000 + "<hr>" * 20_000, "<b>" * 20_000 + "<body>" * 5000, "<li><ul>" + "<b>" * 20_000 + "<li>" * 2000):
        site_style.main_text(site_style.parse(odd), {}, 0.35)
    assert time.time() - began < 30
    long = "<p>" + "word " * 1_000_000 + '</p><p title="a>b">end'
    assert len(site_style.main_text(site_style.parse(long), {}, 0.35)) == 5 * 1_000_000 - 1 + 4


def test_style_trees_remove_what_a_host_repeats(spark):
    page = "<body><div id=top><span>Our site</span></div><div id=text><div>{0} story {0}</div></div></body>"
    data = [(i, "http://H.org/x", page.format(i), "clash") for i in range(8)] + [(99, None, None, "clash"), (98, "http://other.org", page.format(1), "clash")]
    pages = spark.createDataFrame(data, "page_id long, url string, html string, text string")
    for way in ({}, {"broadcast_rows": 0, "group_pages": 3}):
        got = {r.page_id: (r.text, r.n_chars) for r in site_style.extract(pages, scratch(spark), **way).collect()}
        assert len(got) == 10 and got[3] == ("3 story 3", 9) and got[99] == ("", 0) and got[98] == ("Our site\n1 story 1", 18)
        assert site_style.extract(pages.limit(0), scratch(spark), **way).count() == 0


def article_text(page):
    import html

    inner = re.search("<article>(.*?)</article>", page, re.S)[1]
    blocks = (" ".join(html.unescape(re.sub("<[^>]*>", "", b.replace("<br>", " "))).split()) for b in re.split("</?(?:p|h1)>", inner))
    return "\n".join(filter(None, blocks))


def test_main_text_of_the_table(spark):
    pages = {r.page_id: r.html for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()}
    for r in registry.op2_main_text(spark, "/root/testdata/sf0.01").collect():
        assert r.text == article_text(pages[r.page_id]) and r.n_chars == len(r.text)


def test_the_tree_tells_menus_from_text_where_no_markup_does(spark):
    """Pages without an article tag, in a template that has no telling tag or name: the tree alone takes it off; without the tree it all stays."""
    from pyspark.sql import functions as F

    table = spark.read.parquet("/root/testdata/sf0.1/pages.parquet")
    top = "<div><div class=a><span>Home</span><span>News</span></div><p>Welcome to our pages.</p></div>"
    bare = F.regexp_replace(F.regexp_replace("html", "<article>", f"{top}<div><div>"), "</article>", "</div></div><div><p>All rights reserved.</p></div>")
    pages = {r.page_id: r.html for r in table.collect()}
    dressed = table.withColumn("html", bare)
    whole = {r.page_id: r.text for r in site_style.extract(dressed, scratch(spark)).collect()}
    assert all(whole[i] == article_text(page) for i, page in pages.items())
    none = {r.page_id: r.text for r in site_style.extract(dressed, scratch(spark), min_pages=1 << 30).collect()}
    assert all("Welcome to our pages." in none[i] and "All rights reserved." in none[i] and none[i] != whole[i] for i in pages)


def test_warc_round_trip(spark, tmp_path):
    data = [(1, "http://a", "same"), (2, "http://b\n", "same"), (3, None, None), (4, "u", ""), (5, "u", "ünï"), (2, "http://b\n", "same"), (None, "u", "alone")]
    pages = spark.createDataFrame(data, "page_id long, url string, html string")
    work = scratch(spark)
    manifest = warc.write_archives(pages.coalesce(1), work, archive_bytes=1)
    assert manifest.agg({"records": "sum"}).first()[0] == len(data)
    got = sorted(((r.page_id or 0, r.payload_bytes, r.record_type, r.refers_to, bytes(r.payload or b"")) for r in warc.read_archives(manifest, with_payload=True, span_bytes=1).collect()), key=str)
    assert got == sorted([(1, 4, "revisit", 2, b""), (2, 4, "response", None, b"same"), (2, 4, "response", None, b"same"), (3, 0, "revisit", 4, b""), (4, 0, "response", None, b""), (5, 5, "response", None, "ünï".encode()), (0, 5, "response", None, b"alone")], key=str)
    path = manifest.first()["path"]
    with zipfile.ZipFile(path) as archive:
        assert archive.testzip() is None and set(archive.namelist()) == {warc.DATA, warc.INDEX}
    plain = tmp_path / "plain.zip"
    with zipfile.ZipFile(plain, "w") as archive:  # a writer without ZIP64 records
        archive.writestr("other.txt", "x"), archive.writestr(warc.DATA, b"abc")
    with open(plain, "rb") as file:
        at, size = warc.directory(file)[warc.DATA]
        file.seek(at)
        assert file.read(size) == b"abc"
    nothing = warc.write_archives(pages.limit(0), scratch(spark))
    assert warc.read_archives(nothing).count() == 0
