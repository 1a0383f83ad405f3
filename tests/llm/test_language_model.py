"""Operator 6 against a brute-force model with the same quantisation."""

import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from catchment.llm import language_model as lm
from catchment.llm import registry, shared

SMALL = "/root/testdata/sf0.001"
COLUMNS = "doc_id long, text string, word string, n long, row long"
ODD = [(1, None, "a", 1, 2), (2, "", None, 1, 2), (3, "One one two", "c", None, 2), (3, "One one two", "c", None, 2), (5, "x " * 50_000 + "end", "d", 0, 0), (6, " \n\t\x0b ", "e", 0, 0), (7, "Été\u00a0ß \u3000 one", "f", 0, 0)]


def tokens(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")) + ["\n"]


def quantised(n):
    """The middle of a count's level on a scale of powers of 1.5."""
    if n < 2:
        return float(n)
    q = int(math.log(n) / math.log(1.5) + 1e-9)
    return (1.5**q + 1.5 ** (q + 1)) / 2 if q else 1.0


def brute(rows, taught, mu=200.0):
    """(n_tokens, n_known, train_tokens, base_score, score) of each row of ``rows``: key, text."""
    words, pairs = Counter(), Counter()
    for (_, text), learn in zip(rows, taught, strict=True):
        if learn:
            own = tokens(text)
            words.update(own)
            pairs.update(zip(["\n", *own], own, strict=False))
    n = sum(words.values())
    norm = n + 0.5 * (len(words) + 1)
    out = []
    for key, text in rows:
        own = tokens(text)
        base = sum(math.log10((words[w] + 0.5) / norm) for w in own)
        score = 0.0
        for a, b in zip(["\n", *own], own, strict=False):
            p = (quantised(pairs[a, b]) + mu * (quantised(words[b]) + 0.5) / norm) / (quantised(words[a]) + mu)
            score += math.log10(min(p, 1.0))
        out.append((key, len(own), sum(words[w] > 0 for w in own), n, base, score))
    return out


def plain(frame):
    return sorted((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, r.base_score, r.score) for r in frame.collect())


def agree(got, want, slack):
    assert [g[:4] for g in got] == [w[:4] for w in want]
    assert [g[4] for g in got] == pytest.approx([w[4] for w in want])
    # a false positive can only raise a count; with many bits a key there are next to none
    assert [g[5] for g in got] == pytest.approx([w[5] for w in want], rel=slack)


@pytest.mark.parametrize(("way", "slack"), [({"bits_per_key": 20_000}, 1e-9), ({"bits_per_key": 20_000, "broadcast_bytes": 0}, 1e-9), ({}, 0.03)])
def test_scores_equal_brute_force(spark, way, slack):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    found = lm.score(docs, shared.crc_mod(docs["doc_id"], 5) != 1, shared.Scratch(spark, "t"), head_words=500, **way)
    agree(plain(found), sorted(brute(rows, [zlib.crc32(str(i).encode()) % 5 != 1 for i, _ in rows])), slack)


def test_registered_query(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    found = registry.op6_language_model(spark, SMALL)
    agree(plain(found), sorted(brute(rows, [zlib.crc32(str(i).encode()) % 5 != 1 for i, _ in rows])), 0.03)
    assert {r.doc_id for r in found.where("held_out").collect()} == {i for i, _ in rows if zlib.crc32(str(i).encode()) % 5 == 1}


@pytest.mark.parametrize("way", [{}, {"broadcast_bytes": 0}, {"head_words": 0}])
@pytest.mark.parametrize("learned", [lambda i: i != 7, lambda i: False])
def test_odd_rows(spark, way, learned, monkeypatch):
    monkeypatch.setattr(lm, "SCORED", 1000)
    odd = spark.createDataFrame(ODD, COLUMNS)
    learn = odd["doc_id"] != 7 if learned(1) else odd["doc_id"] < 0
    found = lm.score(odd, learn, shared.Scratch(spark, "t"), bits_per_key=20_000, **way)
    agree(plain(found), sorted(brute([r[:2] for r in ODD], [learned(r[0]) for r in ODD])), 1e-9)
    assert lm.score(odd.limit(0), learn, shared.Scratch(spark, "t"), **way).count() == 0


def test_long_texts_come_in_pieces(monkeypatch):
    monkeypatch.setattr(lm, "PIECE", 7)
    text = "Aa bb\tccc\n\n dddddddddddddddd e  f \x0b g"
    assert [w.decode() for part in lm.words(text) for w in part] == tokens(text)


def test_filter_counts_are_quantised():
    rng = np.random.default_rng(5)
    h = rng.integers(0, 1 << 64, 5000, np.uint64)
    n = rng.integers(1, 500, 5000)
    top = lm.block_of(h, 64)
    sieve = lm.LogFrequencyFilter.of([lm.block_bits(h[top == b], n[top == b]) for b in range(64)])
    got = lm.LEVEL_COUNTS[sieve.levels(h)]
    want = np.array([quantised(int(x)) for x in n])
    assert (got >= want).all() and (got == want).mean() > 0.95
    assert (sieve.levels(rng.integers(0, 1 << 64, 50_000, np.uint64)) == 0).mean() > 0.97
    assert sieve.bits.nbytes * 8 < 12.5 * (lm.levels(n) + 1).sum() + 64 * 64


def test_a_filter_on_shelves_is_asked_once(spark, monkeypatch):
    """Several batches and shelves of several blocks give the scores of the filter that is broadcast; nothing is scored for the tail anew, and rows asked do not grow with batches times blocks."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").repartition(4)
    learn = shared.crc_mod(docs["doc_id"], 5) != 1
    monkeypatch.setattr(lm, "n_shelves_for", lambda text_bytes, n_blocks: n_blocks // 8, raising=False)
    one = lm.score(docs, learn, shared.Scratch(spark, "t"), broadcast_bytes=0, head_words=500)
    plan = one._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("CoGroup") == 2
    two = lm.score(docs, learn, shared.Scratch(spark, "t"), head_words=500)
    agree(plain(one), plain(two), 1e-12)
    monkeypatch.undo()
    gb = 1 << 30
    assert lm.n_shelves_for(30 * gb, lm.n_blocks_for(30 * gb)) <= 2048 and lm.n_shelves_for(0, lm.n_blocks_for(0)) == lm.LEAST_BLOCKS
