"""Language identification by compression against per-language raw-content dictionaries.

Every known language gets a zstandard dictionary of raw text. A text is encoded with each of them, in
chunks of ``CHUNK`` bytes, so that every part of a long text meets the dictionary, and goes to the
language whose encoding is smallest. The margin to the next language gives the score, in bytes; as a share of the smallest
encoding it is held against the model's ``cut``, and a text with a narrower margin is rejected.

The fit takes bounded samples, drawn by the hash of the key: for the dictionaries, rows of about twice ``dict_bytes`` bytes of text a language
(``total_bytes`` in all), of which each gives at most ``excerpt`` characters; for the cut, about ``calibration_rows`` other rows a language. The cut is the
least margin above which at most ``error_rate`` of these rows are wrong, but at most one that rejects ``max_rejected`` of the right ones. Predictions read the whole text.

Defined results: a null text, or one without a letter, is ``und`` with score 0; a table without any
labelled row makes every text ``und``; more than ``max_langs`` languages are an error; ties go to the language with more training rows, then by name;
repeated rows are kept; further columns of the input are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import kept_rows, tidied

CHUNK = 8192
#: Compression levels: the first for every text, the next where the margin is below ``SURE`` bytes.
LEVELS = (3, 9)
SURE = 24
UNDETERMINED = "und"
LETTER = re.compile(r"[^\W\d_]")
#: ASCII characters that are no letters become spaces.
BLANKED = bytes(c if c > 127 or chr(c).isalpha() else 32 for c in range(256))


def normalised(text: str) -> bytes:
    """Lower-case words of ``text``, divided by single spaces."""
    return b" ".join(text.lower().encode("utf-8", "replace").translate(BLANKED).split())


@dataclass(frozen=True)
class Model:
    """(language, dictionary) pairs, most frequent language first; ``cut``: the least margin, as a share of the smallest encoding, that is accepted."""

    langs: tuple[tuple[str, bytes], ...]
    cut: float = 0.0


def dictionaries(samples: list[tuple[str, str]], langs: list[str], dict_bytes: int) -> tuple[tuple[str, bytes], ...]:
    """Dictionaries of ``dict_bytes`` bytes at most from (language, text) samples, each distinct text once, in the given order."""
    taken: dict[str, dict[bytes, None]] = {c: {} for c in langs}
    for lang, text in samples:
        taken[lang].setdefault(normalised(text))
    return tuple((c, (b" ".join(taken[c])[:dict_bytes] + b" ")) for c in langs)


def cut_of(share: np.ndarray, right: np.ndarray, error_rate: float, max_rejected: float) -> float:
    """The least margin above which at most ``error_rate`` are wrong, without rejecting more than ``max_rejected`` of the right ones."""
    order = np.argsort(-share, kind="stable")
    share, right = share[order], right[order]
    last = np.flatnonzero(np.r_[share[1:] != share[:-1], True][: len(share)])  # of each margin
    wrong = np.cumsum(~right)[last] / (last + 1)
    fine = last[wrong <= error_rate]
    least = float(share[fine[-1]]) if len(fine) else float("inf")
    return min(least, float(np.quantile(share[right], max_rejected, method="lower")) if right.any() else 0.0)


def fit(
    docs: DataFrame, learn: Column, *, key: str = "doc_id", text: str = "text", lang: str = "lang", dict_bytes: int = 512_000, excerpt: int = 64_000, calibration_rows: int = 300,
    error_rate: float = 0.001, max_rejected: float = 0.002, max_langs: int = 1000, total_bytes: int = 64 << 20,
) -> Model:
    """A model learned from the rows that ``learn`` marks."""
    known = docs.where(learn & docs[lang].isNotNull() & docs[text].isNotNull()).select(docs[key].alias("key"), docs[lang].alias("lang"), docs[text].alias("text"))
    size = F.least(F.octet_length("text"), F.lit(excerpt))
    found = known.groupBy("lang").agg(F.count("*").alias("n"), F.sum(size).alias("size")).limit(max_langs + 1).collect()
    if len(found) > max_langs:
        raise ValueError(f"more than {max_langs} languages")
    if not found:
        return Model(())
    counts = sorted(found, key=lambda r: (-r["n"], r["lang"]))
    dict_bytes = min(dict_bytes, total_bytes // len(counts))
    shares = {r["lang"]: min(0.75, 2 * dict_bytes / max(1, r["size"])) for r in counts}
    tried = {r["lang"]: min(1.0, shares[r["lang"]] + calibration_rows / r["n"]) for r in counts}
    by_lang = lambda x: F.create_map(*[F.lit(v) for kv in x.items() for v in kv])[F.col("lang")]
    drawn = known.withColumn("draw", F.pmod(F.xxhash64("key", F.lit(7)), F.lit(1 << 20)) / float(1 << 20))
    rows = drawn.where(F.col("draw") < by_lang(shares)).select("key", "lang", F.substring("text", 1, excerpt).alias("text")).collect()
    rows.sort(key=lambda r: (r["lang"], str(r["key"])))
    model = Model(dictionaries([(r["lang"], r["text"]) for r in rows], [r["lang"] for r in counts], dict_bytes))
    rest = drawn.where((F.col("draw") >= by_lang(shares)) & (F.col("draw") < by_lang(tried)))
    judged = identify(rest.select(F.struct("key", "lang").alias("key"), "text"), model, key="key").where(F.col("lang_pred") != UNDETERMINED)
    table = judged.select("share", (F.col("key.lang") == F.col("lang_pred")).alias("right")).toArrow()
    cut = cut_of(table.column("share").to_numpy(), table.column("right").to_numpy().astype(bool), error_rate, max_rejected) if table.num_rows else 0.0
    return Model(model.langs, cut)


@lru_cache(maxsize=2)
def compressors(model: tuple[tuple[str, bytes], ...], level: int) -> list[zstandard.ZstdCompressor]:
    found = []
    for _, content in model:
        held = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        held.precompute_compress(level=level)
        found.append(zstandard.ZstdCompressor(level=level, dict_data=held, write_content_size=False, write_checksum=False, write_dict_id=False))
    return found


def classify(text: str | None, model: tuple[tuple[str, bytes], ...], levels: tuple[int, ...] = LEVELS, sure: int = SURE) -> tuple[str, float, int, float]:
    """Language, score between 0 and 1, margin in bytes and as a share of the encoding; a margin below ``sure`` bytes is looked at again at the next level."""
    if not model or not text or not LETTER.search(text):
        return UNDETERMINED, 0.0, 0, 0.0
    content = normalised(text) + b" "
    chunks = [content[i : i + CHUNK] for i in range(0, len(content), CHUNK)]
    for level in levels:
        sizes = [sum(len(c.compress(x)) for x in chunks) for c in compressors(model, level)]
        least = min(sizes)
        at = sizes.index(least)
        rest = [s - least for i, s in enumerate(sizes) if i != at]
        if min(rest, default=sure) >= sure:
            break
    margin = min(rest, default=len(content))
    return model[at][0], 1.0 / (1.0 + sum(2.0 ** -min(r, 1000) for r in rest)), margin, margin / least


def rejected(lang: str, share: float, cut: float) -> bool:
    """Undetermined, an exact tie, or a margin narrower than the cut."""
    return lang == UNDETERMINED or share <= 0 or share < cut


def identify(docs: DataFrame, model: Model, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``lang_pred``, ``score``, ``margin`` (bytes), ``share`` (of the encoding) and ``rejected`` of every text. One scan, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [classify(x.as_py(), model.langs) for x in batch.column(1)]
            lang, score, margin, share = (list(x) for x in zip(*found, strict=True)) if found else ([], [], [], [])
            out = [batch.column(0), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(margin, pa.int64()), pa.array(share, pa.float64())]
            out.append(pa.array([rejected(c, s, model.cut) for c, _, _, s in found], pa.bool_()))
            yield pa.RecordBatch.from_arrays(out, ["key", "lang_pred", "score", "margin", "share", "rejected"])
        compressors.cache_clear()

    kind = docs.schema[key].dataType.simpleString()
    schema = f"key {kind}, lang_pred string, score double, margin long, share double, rejected boolean"
    return docs.select(docs[key].alias("key"), docs[text].alias("text")).mapInArrow(tidied(run), schema).withColumnRenamed("key", key)


def accepted(docs: DataFrame, model: Model, *, text: str = "text") -> DataFrame:
    """The rows, with all their columns, whose language is clear."""

    def keep(texts: list[str | None]) -> list[bool]:
        found = (classify(t, model.langs) for t in texts)
        return [not rejected(lang, share, model.cut) for lang, _, _, share in found]

    return kept_rows(docs, text, keep, compressors.cache_clear)
