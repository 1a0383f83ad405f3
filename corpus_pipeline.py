"""A training corpus from raw documents: quality, language, near-duplicates, benchmark passages, packing.

Each stage works on all that its predecessor kept and, but for the last, returns the columns of
``documents``. Stages are written to Parquet and read again between them. A stage's result is lazy and may read scratch tables of
its own, so several runs and stages can be planned before any is executed.

Defined results: a null or empty text is judged as an empty one by the quality stage and has no language, so it goes at the language
stage; texts of any length are taken whole; a repeated row is judged like its first; of equal or similar texts the smallest id stays,
and an id that stands in several rows stays once; documents without an id are kept by all stages up to packing; an empty table gives an empty result
with the same columns. Further columns are kept as they are; ``n_chars`` is set anew where passages are cut, if there is such a column.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from catchment.llm import decontamination, language_id, packing, quality, shared, simhash

#: Documents whose score is below go. Lower than the classifier's even odds: the stage drops what is surely low, not what is in doubt.
QUALITY_CUT = 0.3


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, learned on two of three labelled folds, does not take for low quality."""
    labels = shared.pinned(spark, f"{sf_dir}/labels.parquet", "doc_id", "quality")
    model = quality.fit(docs, labels, shared.crc_mod(F.col("doc_id"), 3) != 1, shared.Scratch(spark, "quality"))
    return quality.accepted(docs, model, cut=QUALITY_CUT)


def language_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language compression tells; texts without letters, exact ties and margins below the model's own cut go."""
    shared.small_batches(spark)
    return language_id.accepted(docs, language_id.fit(docs, shared.crc_mod(F.col("doc_id"), 5) != 0))


def near_duplicate_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each group linked by five-word shingles of similarity 0.8 or more."""
    shared.small_batches(spark)
    return simhash.similar_one_of_each(docs, shared.Scratch(spark, "near-duplicates"))


def benchmark_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the passages they share with the benchmark."""
    items = shared.pinned(spark, f"{sf_dir}/benchmark.parquet", "item_id", "text")
    return decontamination.decontaminated(docs, items, length="n_chars" if "n_chars" in docs.columns else None)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all that is left, in windows mixed by source."""
    shared.small_batches(spark)
    return packing.pack(docs, shared.Scratch(spark, "packing"))


STAGES = [
    ("quality classifier", quality_filter),
    ("language id", language_filter),
    ("simhash near-duplicates", near_duplicate_filter),
    ("benchmark decontamination", benchmark_filter),
    ("packing", packed),
]

#: No SQL: classifiers, fingerprints and tokenizers are outside of it. Tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole ``documents`` table. What a stage left in the shared folder goes once its result is written; the last stage's tables stay, since the result reads them."""
    between = shared.Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES[:-1]):
        with shared.gathered() as made:
            docs = between.table(stage(spark, docs, sf_dir), f"stage-{k}")
        for scratch in made:
            scratch.drop()
        if k:
            between.drop(f"stage-{k - 1}")
    return STAGES[-1][1](spark, docs, sf_dir)
