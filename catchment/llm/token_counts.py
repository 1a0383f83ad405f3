"""Token counts: byte-level BPE lengths from Arrow batches, ids are never returned.

The counts are those of the ``tokenizers`` library for the given vocabulary. Strings of special tokens are parted off first, as the
library does it. The rest is cut into pieces of about ``PIECE`` characters before a single space
that stands between two non-blank characters: the splitting pattern always starts a new pre-token
there, so the sum over pieces is the count of the whole text. A long run of blanks, which holds no such boundary, is one
pre-token by itself (but for its last blank, where a word follows), and goes past the splitting pattern straight to the merges. Pieces
are encoded in batches of about ``BATCH_BYTES`` bytes, so that one very long text costs no more memory than many short ones; only
a single unbroken word can be longer than a batch.

Batches of characters that every Unicode version classifies alike go to the equivalent ``tiktoken`` encoder,
which holds the same ranks and splitting pattern and is about four times as fast; other pieces go, in batches too, to
``tokenizers`` itself.

Defined results: a null text counts as empty (0 bytes, 0 tokens); repeated rows are kept, one result
each; an empty table gives an empty result; further columns of the input are ignored.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator
from functools import cache

from catchment import _tokenizer_assets
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from tokenizers import Tokenizer

from .shared import tidied

PIECE = 65_536
BATCH_BYTES = 1 << 20
#: Characters outside of this set take the slow way.
UNUSUAL = re.compile("[^\t\n\r -~¡-įı-ɏ–-„…€]")
SAFE_CUT = re.compile(r"(?<=\S) (?=\S)")
#: Runs of blanks, between characters that no reading of the pattern takes for blanks, that are too long for its backtracking.
LONG_BLANK = re.compile(r"(?<!\s)[\t\n\r ]{257,}(?!\s)")


def pieces(text: str, size: int = PIECE) -> list[str]:
    """``text`` cut at safe boundaries into pieces of ``size`` characters or a little more."""
    out, start = [], 0
    while len(text) - start > size:
        cut = SAFE_CUT.search(text, start + size)
        if not cut:
            break
        out.append(text[start : cut.start()])
        start = cut.start()
    out.append(text[start:])
    return out


@cache
def encoders(name: str) -> tuple[Tokenizer, tiktoken.Encoding | None, str]:
    """The library's tokenizer, its fast equivalent where there is one, and the special strings' pattern."""
    slow = Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json"))
    special = "|".join(re.escape(t.content) for t in slow.get_added_tokens_decoder().values())
    with open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return slow, tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}), special


def parts(text: str, name: str, size: int = PIECE) -> tuple[int, list[str], list[str]]:
    """Special tokens of a text, its pieces, and its long runs of blanks; their counts add up to the text's."""
    special = encoders(name)[2]
    between = re.split(special, text) if special and "<|" in text else [text]
    found, runs = [], []
    for piece in (p for part in between for p in pieces(part, size)):
        at = 0
        for run in LONG_BLANK.finditer(piece):
            end = run.end() - (run.end() < len(piece))  # the last blank may begin the next pre-token
            found.append(piece[at : run.start()])
            runs.append(piece[run.start() : end])
            at = end
        found.append(piece[at:])
    return len(between) - 1, [p for p in found if p], runs


def lengths(texts: list[str], name: str) -> list[int]:
    """Token counts of pieces without special tokens or long runs of blanks, in one batch for each encoder."""
    slow, fast, _ = encoders(name)
    out = [0] * len(texts)
    rest = [i for i, text in enumerate(texts) if UNUSUAL.search(text)]
    other = set(rest)
    usual = [i for i in range(len(texts)) if i not in other]
    for i, found in zip(usual, fast.encode_ordinary_batch([texts[i] for i in usual], num_threads=1), strict=True):
        out[i] = len(found)
    if rest:
        for i, found in zip(rest, slow.encode_batch([texts[i] for i in rest], add_special_tokens=False), strict=True):
            out[i] = len(found.ids)
    return out


def batch_lengths(texts: list[str | None], name: str, batch_bytes: int = BATCH_BYTES) -> tuple[list[int], list[int]]:
    """UTF-8 bytes and tokens of each text, encoded in batches of even size."""
    n_bytes, n_tokens = [0] * len(texts), [0] * len(texts)
    held: list[str] = []
    owners: list[int] = []
    load = 0
    merges = encoders(name)[1]._encode_single_piece

    def flush() -> None:
        nonlocal load
        for i, n in zip(owners, lengths(held, name), strict=True):
            n_tokens[i] += n
        held.clear()
        owners.clear()
        load = 0

    for i, text in enumerate(texts):
        n_bytes[i] = len((text or "").encode("utf-8", "surrogatepass"))
        n_tokens[i], found, runs = parts(text or "", name)
        n_tokens[i] += sum(len(merges(run)) for run in runs)
        for piece in found:
            held.append(piece)
            owners.append(i)
            load += len(piece)
            if load >= batch_bytes:
                flush()
    flush()
    return n_bytes, n_tokens


def count_tokens(docs: DataFrame, *, key: str = "doc_id", text: str = "text", name: str = "byte_bpe_50k", limit: int = 512) -> DataFrame:
    """Bytes and tokens of every text, and whether it holds more than ``limit`` tokens. One scan, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_bytes, n_tokens = batch_lengths(batch.column(1).to_pylist(), name)
            tokens = pa.array(n_tokens, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n_bytes, pa.int64()), tokens, pa.array([n > limit for n in n_tokens], pa.bool_())], ["key", "n_bytes", "n_tokens", "over_limit"])

    kind = docs.schema[key].dataType.simpleString()
    found = docs.select(docs[key].alias("key"), docs[text].alias("text")).mapInArrow(tidied(run), f"key {kind}, n_bytes long, n_tokens long, over_limit boolean")
    return found.withColumnRenamed("key", key)
