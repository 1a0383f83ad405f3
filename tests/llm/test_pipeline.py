"""The pipeline, stage by stage, against plain versions of its decisions."""

import corpus_pipeline
from pyspark.sql import functions as F

from catchment.llm import decontamination, language_id, packing, quality, shared

SMALL = "/root/testdata/sf0.001"
ODD = [(1, None, None, None, None, 1.0), (2, "", "en", "s", 0, 2.0), (3, "The same text again and again.", "en", "s", 30, None), (3, "The same text again and again.", "en", "s", 30, None), (4, "The same text again and again.", "en", None, 30, 0.0), (None, "Another text.", "en", "s", 13, 0.0), (5, "word " * 200_000, "en", "s", 1_000_000, 0.5)]


def least_of_groups(rows):
    from test_similar import least_of_groups as found

    return found(rows)


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    held = [docs]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, held[-1], SMALL).write.parquet(f"{tmp_path}/{k}")
        held.append(spark.read.parquet(f"{tmp_path}/{k}"))
        assert k == 4 or held[-1].columns == docs.columns
    rows = [{r.doc_id: r for r in h.collect()} for h in held[:5]]
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    model = quality.fit(docs, labels, shared.crc_mod(F.col("doc_id"), 3) != 1, shared.Scratch(spark, "t"))
    assert set(rows[1]) == {i for i, r in rows[0].items() if quality.scores([r.text], model)[0] >= 0.3}
    langs = language_id.fit(held[1], shared.crc_mod(F.col("doc_id"), 5) != 0)
    assert set(rows[2]) == {i for i, r in rows[1].items() if not language_id.rejected(*(language_id.classify(r.text, langs.langs)[k] for k in (0, 3)), langs.cut)}
    assert set(rows[3]) == least_of_groups([(i, r.text) for i, r in rows[2].items()])
    items = spark.read.parquet(f"{SMALL}/benchmark.parquet")
    hit = {r.doc_id for r in decontamination.contaminated(held[3], items).where("contaminated").collect()}
    assert hit and all(rows[4][i] == r for i, r in rows[3].items() if i not in hit)
    assert decontamination.contaminated(held[4], items).where("contaminated").count() == 0
    ids = {i: packing.WordIds("word_bpe_49k", "<u2").of(r.text or "") for i, r in rows[4].items()}
    packed = held[5].groupBy("doc_id").agg(F.sum("length").alias("n"), F.max("doc_tokens").alias("m")).collect()
    assert {r.doc_id: (r.n, r.m) for r in packed} == {i: (len(x) // 2 + 1,) * 2 for i, x in ids.items()}


def test_runs_do_not_disturb_each_other(spark):
    """Two runs planned before either is executed."""
    first, second = corpus_pipeline.run(spark, SMALL), corpus_pipeline.run(spark, SMALL)
    want = sorted((r.doc_id, r.start, r.length, r.ids_crc32) for r in second.collect())
    assert want and sorted((r.doc_id, r.start, r.length, r.ids_crc32) for r in first.collect()) == want


def test_odd_rows_and_empty_tables(spark):
    odd = spark.createDataFrame(ODD, "doc_id long, text string, lang string, source string, n_chars long, score double")
    for docs in (odd, odd.limit(0), odd.drop("n_chars")):
        for name, stage in corpus_pipeline.STAGES:
            found = stage(spark, docs, SMALL)
            rows = found.collect()
            if name == "packing":
                assert len(rows) >= docs.count()
            else:
                assert found.columns == docs.columns and len(rows) <= docs.count()
    language = corpus_pipeline.language_filter(spark, odd, SMALL)
    assert {r.doc_id for r in language.collect()} <= {3, 4, 5, None}
    near = corpus_pipeline.near_duplicate_filter(spark, odd, SMALL).collect()
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in near) == [(False, 1), (False, 3), (False, 5), (True, 0)]
