"""SentencePiece encoding and decoding by a streaming Viterbi search.

A text becomes `▁` + text with spaces as `▁` (the model file's own normalisation, whose name is identity). The search walks it
once, holds scores for the positions that a piece can still reach, and hands out ids as soon as all surviving back-pointer
paths run through one boundary. Characters that no piece covers become UTF-8 byte pieces, as the library does. Equal sums:
the longest last piece wins, as in the library.

The public vocabulary file was trained by merging, and its piece scores are merge ranks; the search here takes them as the
piece scores of a unigram model. Ids therefore equal those of the library with the same pieces under model type UNIGRAM (tests
switch the type in memory and compare), not those of its merge procedure; both decode to the same text.

Where two neighbouring characters stand side by side in no piece, no piece spans them, and all surviving paths converge
there whatever follows. In this vocabulary `▁` after another character is such a place, and so is the step between a letter and
any other character; both are read off the pieces when the file is loaded. A text is read in windows of bounded length and the
ids of every span are committed at these places; those of short spans are remembered in a bounded table, since they can't
depend on what stands around them. A span without such a place goes through the search in parts and commits wherever its
paths converge by their scores.

Defined results: null text is empty and has no ids; repeated rows stay repeated; a text's own `▁` decodes to a space, so
round_trip is false for it; other columns are not read.
"""

from __future__ import annotations

import hashlib
import os
import re
from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import arrow

MODEL = "piece_bpe_32k.model"
SPACE = "▁"
UNKNOWN_PENALTY = 10.0
NO_SCORE = -1e6
MEMO = 350_000
WINDOW = 1 << 14  # characters of a text read at a time
PART = 256  # characters of a long span fed at a time
LONG = 2  # times the longest piece; spans above it are streams of their own
_NORMAL, _UNKNOWN, _BYTE, _USER = 1, 2, 6, 4


class Lexicon:
    def __init__(self, pieces: list[tuple[str, float, int]]):
        # the file gives runs of spaces a score of -1e9; one below the least of the others does the same in a sum
        least = min(s for _, s, kind in pieces if kind in (_NORMAL, _USER) and s > NO_SCORE) - 1
        self.scores = {p: (i, max(s, least)) for i, (p, s, kind) in enumerate(pieces) if kind in (_NORMAL, _USER)}
        self.longest = max(map(len, self.scores))
        self.bytes = {int(p[3:5], 16): i for i, (p, _, kind) in enumerate(pieces) if kind == _BYTE}
        self.unknown = next((i for i, (_, _, kind) in enumerate(pieces) if kind == _UNKNOWN), 0)
        self.unknown_score = min(s for _, s in self.scores.values()) - UNKNOWN_PENALTY
        self.pairs = {p[i : i + 2] for p in self.scores for i in range(len(p) - 1)}
        # every beginning of a piece: (id, score) if it is a piece itself, else None; a miss means that no longer one follows
        self.table: dict[str, tuple[int, float] | None] = {}
        for p in self.scores:
            for i in range(1, len(p)):
                self.table.setdefault(p[:i], None)
        self.table.update(self.scores)
        self.back = [bytes([int(p[3:5], 16)]) if kind == _BYTE else p.encode() if kind in (_NORMAL, _USER) else b"" for p, _, kind in pieces]
        self.segment = self._segments()
        self.memo = _Committed(self)
        sizes = np.array([len(b) for b in self.back], dtype=np.int64)
        self.blob, self.sizes, self.places = np.frombuffer(b"".join(self.back), dtype=np.uint8), sizes, np.cumsum(sizes) - sizes

    def _segments(self) -> re.Pattern:
        """Splits a text only where the vocabulary proves a boundary: before a space sign, and between letters and others."""
        letters = "".join(sorted({c for p in self.pairs for c in p if c.isalpha()}))
        if any(b == SPACE != a for a, b in self.pairs):
            return re.compile("(?s).+")
        if any((a in letters) != (b in letters) and a != SPACE for a, b in self.pairs):
            return re.compile(f"{SPACE}+[^{SPACE}]*|[^{SPACE}]+")
        return re.compile(f"{SPACE}*[{re.escape(letters)}]+|{SPACE}*[^{re.escape(letters)}{SPACE}]+|{SPACE}+")

    def _fallback(self, char: str) -> list[int]:
        return [self.bytes[b] for b in char.encode()] if self.bytes else [self.unknown]

    def pieces(self, text: str, window: int = WINDOW):
        """Packed ids of text (32-bit numbers in machine order), handed out as they are committed.

        The text is read a window at a time. Spans that end at a proven boundary are looked up among those committed before, or
        searched; the open span at a window's end waits for the next, as a stream of its own once it is long.
        """
        memo, waiting, stream, last = self.memo, "", None, ""
        for at in range(0, len(text), window):
            some = text[at : at + window].replace(" ", SPACE)
            if at == 0:
                some = SPACE + some
            if stream is not None:
                more = self.segment.match(last + some).end() - 1  # as far as the open span goes on
                yield stream.feed(some[:more])
                if more == len(some):
                    last = some[-1]
                    continue
                yield stream.feed("", True)
                stream, some = None, some[more:]
            spans = self.segment.findall(waiting + some)
            waiting = spans.pop()
            if len(memo) > MEMO:
                memo.clear()
            yield b"".join([memo[x] for x in spans])
            if len(waiting) > LONG * self.longest:
                stream, last = Stream(self), waiting[-1]
                yield stream.feed(waiting)
                waiting = ""
        if stream is not None:
            yield stream.feed("", True)
        elif waiting:
            yield memo[waiting]

    def packed(self, text: str) -> bytes:
        return b"".join(self.pieces(text))

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.packed(text), dtype=np.int32).tolist()

    def decode(self, ids) -> str:
        ids = np.asarray(ids, dtype=np.int64)
        sizes = self.sizes[ids]
        ends = np.cumsum(sizes)
        at = np.arange(ends[-1] if len(ends) else 0) + np.repeat(self.places[ids] - ends + sizes, sizes)
        return self.blob[at].tobytes().decode("utf-8", "replace").replace(SPACE, " ").removeprefix(" ")


class Stream:
    """The search over a text that arrives in parts. Only what follows the last committed boundary is held."""

    __slots__ = ("lexicon", "text", "at", "score", "origin", "piece")

    def __init__(self, lexicon: Lexicon):
        self.lexicon, self.text, self.at = lexicon, "", 0
        self.score, self.origin, self.piece = [0.0], [0], [None]  # best sum of each position, where its last piece begins, its id

    def feed(self, more: str, end: bool = False) -> bytes:
        """The ids that `more` allows to commit; at the end, all that are left."""
        lex = self.lexicon
        text = self.text = self.text + more
        get, n, unknown = lex.table.get, len(text), lex.unknown_score
        score, origin, piece = self.score, self.origin, self.piece
        grow = n + 1 - len(score)
        score += [None] * grow
        origin += [0] * grow
        piece += [None] * grow
        # a position is gone through once the longest piece from it is in sight
        upto = n if end else max(self.at, n - lex.longest + 1)
        for i in range(self.at, upto):
            here, k = score[i], i + 1
            known = get(text[i:k], 0)
            if not known:
                # no piece of one character: byte pieces stand in
                if score[k] is None or here + unknown > score[k]:
                    score[k], origin[k], piece[k] = here + unknown, i, None
            while known != 0:
                if known:
                    best = here + known[1]
                    old = score[k]
                    if old is None or best > old:
                        score[k], origin[k], piece[k] = best, i, known[0]
                k += 1
                if k > n:
                    break
                known = get(text[i:k], 0)
        self.at = upto
        if end:
            return self._ids(n)
        common = self._common()
        ids = self._ids(common)
        if common:
            self.text, self.at = text[common:], upto - common
            del score[:common], origin[:common], piece[:common]
            self.origin = [max(0, x - common) for x in origin]
        return ids

    def _common(self) -> int:
        """The last boundary on which the best paths of all open positions converge; every later path goes through one of these."""
        open_at = {k for k in range(self.at, len(self.score)) if self.score[k] is not None}
        while len(open_at) > 1:
            last = max(open_at)
            open_at.discard(last)
            open_at.add(self.origin[last])
        return open_at.pop()

    def _ids(self, upto: int) -> bytes:
        out, k, text, origin, piece = [], upto, self.text, self.origin, self.piece
        while k:
            i = origin[k]
            if piece[k] is None:
                out += self.lexicon._fallback(text[i:k])[::-1]
            else:
                out.append(piece[k])
            k = i
        out.reverse()
        return array("i", out).tobytes()


class _Committed(dict):
    """span between proven boundaries -> packed ids, searched when first met; long spans aren't kept."""

    def __init__(self, lexicon: Lexicon):
        super().__init__()
        self.lexicon = lexicon

    def __missing__(self, span: str) -> bytes:
        if len(span) <= LONG * self.lexicon.longest:
            ids = self[span] = Stream(self.lexicon).feed(span, True)
            return ids
        stream = Stream(self.lexicon)
        parts = [stream.feed(span[at : at + PART]) for at in range(0, len(span), PART)]
        return b"".join([*parts, stream.feed("", True)])


@lru_cache(maxsize=2)
def lexicon(model: str = MODEL) -> Lexicon:
    from sentencepiece import sentencepiece_model_pb2

    if not os.path.isabs(model):
        from topicharvest import _tokenizer_assets

        model = _tokenizer_assets.path(model)
    proto = sentencepiece_model_pb2.ModelProto()
    with open(model, "rb") as f:
        proto.ParseFromString(f.read())
    return Lexicon([(p.piece, p.score, p.type) for p in proto.pieces])


def encoded(docs: DataFrame, key: str = "doc_id", text: str = "text", model: str = MODEL, carry: tuple[str, ...] = ()) -> DataFrame:
    """key and the columns of `carry`, n_chars, n_ids, ids, round_trip (decoding gives the text again)."""
    names = list(dict.fromkeys([key, *carry]))
    typed = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in names)

    def run(batches):
        lex = lexicon(model)
        for batch in batches:
            sizes, ids, good = [], [], []  # ids stay packed until Arrow takes them
            for value in batch.column(batch.schema.get_field_index(text)):
                t = value.as_py() or ""
                sizes.append(len(t))
                ids.append(lex.packed(t))
                good.append(lex.decode(np.frombuffer(ids[-1], dtype=np.int32)) == t)
            counts = np.array([len(x) // 4 for x in ids], dtype=np.int64)
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in names), pa.array(sizes, pa.int64()), pa.array(counts, pa.int64()), pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]), pa.int32()), pa.array(np.frombuffer(b"".join(ids), dtype=np.int32))), pa.array(good, pa.bool_())], names=[*names, "n_chars", "n_ids", "ids", "round_trip"])

    return arrow(docs.select(*dict.fromkeys([*names, text])), run, f"{typed}, n_chars long, n_ids long, ids array<int>, round_trip boolean")


def decoded(rows: DataFrame, key: str = "doc_id", ids: str = "ids", model: str = MODEL) -> DataFrame:
    """key and the text that ids stand for."""
    kind = rows.schema[key].dataType.simpleString()

    def run(batches):
        lex = lexicon(model)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([lex.decode(x or []) for x in batch.column(1).to_pylist()], pa.string())], names=[key, "text"])

    return arrow(rows.select(key, ids), run, f"`{key}` {kind}, text string")


def ids_digest(ids: list[int]) -> str:
    return hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
