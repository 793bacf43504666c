"""Token counts of texts of any length.

Texts up to CHUNK characters go to the library whole. A longer one is encoded in overlapping chunks with character
offsets. Two neighbours are joined at a place that is proven stable: the pre-tokenizer's pattern never joins a non-space
to a following space, so wherever a space or newline follows a non-space every encoding that sees both characters has a
token boundary, and what stands on one side doesn't change the other. The join takes such a place of the overlap where
both encodings begin a token; if there is none, the overlap of this pair is doubled until there is (at worst the chunks
become one).

Defined results: null text is empty and has 0 tokens; repeated rows stay repeated; other columns are not read.
"""

from __future__ import annotations

import os
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow

VOCABULARY = "byte_bpe_50k.json"
CHUNK = 1 << 16
OVERLAP = 512
SLICE_CHARS = 1 << 20


@lru_cache(maxsize=2)
def tokenizer(vocabulary: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    if not os.path.isabs(vocabulary):
        from topicharvest import _tokenizer_assets

        vocabulary = _tokenizer_assets.path(vocabulary)
    return Tokenizer.from_file(vocabulary)


class _Piece:
    """The encoding of text[start:end]: ids and where each token begins, in the whole text's characters."""

    def __init__(self, tok, text: str, start: int, end: int):
        self.start, self.end = start, end
        e = tok.encode(text[start:end], add_special_tokens=False)
        self.ids = np.array(e.ids, dtype=np.int64)
        self.begins = start + np.array([x for x, _ in e.offsets], dtype=np.int64)

    def cut(self, at: int) -> int:
        return int(np.searchsorted(self.begins, at, side="left"))


def stable(text: str, at: int) -> bool:
    return text[at] in " \n" and not text[at - 1].isspace()


def _join(text: str, left: _Piece, right: _Piece) -> int | None:
    """The last proven boundary of the overlap at which both begin a token and from which both agree, or None."""
    shared = np.intersect1d(left.begins[left.cut(right.start + 1) :], right.begins[: right.cut(left.end)])
    last = None
    for at in shared[::-1].tolist():
        if stable(text, at):
            if last is None:
                last = at  # beyond it the left one may have been cut inside a word
                continue
            if np.array_equal(left.ids[left.cut(at) : left.cut(last)], right.ids[right.cut(at) : right.cut(last)]):
                return at
            return None
    return last


def spliced(tok, text: str, chunk: int = CHUNK, overlap: int = OVERLAP):
    """Token ids of text, an array at a time."""
    n = len(text)
    left, done = _Piece(tok, text, 0, min(n, chunk)), 0
    while left.end < n:
        end, wide = min(n, left.end + max(chunk, left.end - done)), overlap
        while True:
            start = max(done, left.end - wide)
            right = _Piece(tok, text, start, end)
            if start == done:
                left = right  # no stable place in what the left one has beyond the last join: the two become one
                break
            at = _join(text, left, right)
            if at is not None:
                yield left.ids[left.cut(done) : left.cut(at)]
                left, done = right, at
                break
            wide *= 2
    yield left.ids[left.cut(done) :]


def token_counts(docs: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: str = VOCABULARY, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """key, n_bytes (UTF-8) and n_tokens."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches):
        tok = tokenizer(vocabulary)
        for batch in batches:
            sizes, counts, wait, held = [], [], [], 0

            def flush():
                for i, e in zip([i for i, _ in wait], tok.encode_batch_fast([t for _, t in wait], add_special_tokens=False), strict=True):
                    counts[i] = len(e)
                wait.clear()

            for i, value in enumerate(batch.column(1)):
                t = value.as_py() or ""
                sizes.append(len(t.encode()))
                counts.append(0)
                if len(t) > chunk:
                    counts[i] = sum(len(x) for x in spliced(tok, t, chunk, overlap))
                else:
                    wait.append((i, t))
                    held += len(t)
                    if held > SLICE_CHARS:
                        flush()
                        held = 0
            flush()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(counts, pa.int64())], names=[key, "n_bytes", "n_tokens"])

    return arrow(docs.select(key, text), run, f"`{key}` {kind}, n_bytes long, n_tokens long")


def with_limit(counts: DataFrame, limit: int = 512) -> DataFrame:
    return counts.withColumn("over_limit", F.col("n_tokens") > limit)
