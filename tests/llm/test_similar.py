"""The near-duplicate stage against brute-force Jaccard similarity of five-word shingles."""

import random
from itertools import combinations

import corpus_pipeline

from catchment.llm import shared, simhash


def shingles(text):
    words = (text or "").lower().split()
    n = min(5, len(words))
    return {tuple(words[i : i + n]) for i in range(len(words) - n + 1)} if words else set()


def least_of_groups(rows):
    sets, top = {i: shingles(t) for i, t in rows}, {i: i for i, _ in rows}

    def root(i):
        while top[i] != i:
            i = top[i]
        return i

    for i, j in combinations(sorted(sets), 2):
        a, b = sets[i], sets[j]
        if a == b or 5 * len(a & b) >= 4 * len(a | b) > 0:
            x, y = sorted((root(i), root(j)))
            top[y] = x
    return {i for i in sets if root(i) == i}


def test_stage_keeps_one_of_each_similar_group(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    kept = corpus_pipeline.near_duplicate_filter(spark, docs, "/root/testdata/sf0.001")
    wanted = least_of_groups([(r.doc_id, r.text) for r in docs.collect()])
    assert {r.doc_id for r in kept.collect()} == wanted
    assert len(wanted) == 187  # 11 exact copies, and two near copies 7 and 11 bits apart


def test_chain_short_and_blank_texts(spark):
    base = [f"w{i}" for i in range(60)]
    step = [*base[:57], "x", "y", "z"]
    rows = [(9, " ".join(base)), (4, " ".join(step)), (7, " ".join(["p", "q", *step[2:]])), (1, None), (2, "  "), (3, "one two"), (5, "One  two"), (6, "one three")]
    found = simhash.similar_one_of_each(spark.createDataFrame(rows, "doc_id long, text string"), shared.Scratch(spark, "t"))
    assert {r.doc_id for r in found.collect()} == least_of_groups(rows) == {1, 3, 4, 6}


def test_a_large_group_of_drifted_copies(spark):
    """Copies that each lost and gained words: linked over the most alike, and none of the pairs between groups is left out."""
    rng = random.Random(3)
    rows, base = [], [f"w{i}" for i in range(150)]
    for k in range(250):
        own = list(base)
        for _ in range(rng.choice([1, 3, 6, 9])):
            own[rng.randrange(150)] = f"x{rng.randrange(10_000)}"
        rows.append((1000 - k, " ".join(own)))
    rows += [(2000 + k, " ".join(f"y{rng.randrange(10_000)}" for _ in range(50))) for k in range(50)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 64)
    try:
        found = simhash.similar_one_of_each(docs, shared.Scratch(spark, "t"))
        assert {r.doc_id for r in found.collect()} == least_of_groups(rows)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_bands_of_more_texts_than_a_run(spark, monkeypatch):
    """Forty families of two over one template: families meet in bands without being similar, so bands are wide and stay mixed, and no pair of a family may be missed."""
    monkeypatch.setattr(simhash, "RUN", 1)
    rows, base = [], [f"w{i}" for i in range(200)]
    for k in range(40):
        own = [f"f{k}.{i}" if i in (10, 20, 30) else w for i, w in enumerate(base)]
        rows += [(2 * k + m, " ".join(f"m{k}.{m}.{i}" if i in (60 + 40 * m, 80 + 40 * m) else w for i, w in enumerate(own))) for m in range(2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = simhash.similar_one_of_each(docs, shared.Scratch(spark, "t"))
    wanted = least_of_groups(rows)
    assert len(wanted) == 40
    assert {r.doc_id for r in found.collect()} == wanted
