"""Benchmark decontamination by winnowing.

Every run of 13 words holds nine 5-word grams; the least hash of each nine is kept as a fingerprint on both sides, so
two texts that share 13 consecutive words share a fingerprint. Each fingerprint carries the words that the 13-word windows
around it can reach. Fingerprints of the documents are joined with those of the benchmark on their hash, and every meeting is
extended word by word in both directions: a common run of 13 words or more is hit, so no hash decides alone.
Items under 13 words are one window; as winnowing promises nothing for them, every gram of their length is a fingerprint.

Before the join a bit table of fixed size (SIEVE_BITS), made from the benchmark's fingerprints, drops nearly all fingerprints of
documents that have no partner. A larger benchmark lets more through, but no worker's memory grows with it. A fingerprint that
much of the corpus has (a common passage) meets its partners under SALT keys. Of documents only the fingerprints that pass
and the ranges hit are shuffled, never texts.

Defined results: null text has no words; an empty benchmark contaminates nothing; repeated documents are repeated in the
result; repeated items count once; an item whose id is null counts under the id "null"; other columns are not read.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ASCII_LOWER, arrow, cut, text_or_empty

SPAN = 13
GRAM = 5
SLICE_BYTES = 2 << 20
SIEVE_BITS = 26  # 8 MB
SALT = 16
BROADCAST_ROWS = 200_000

_LOWER = np.frombuffer(ASCII_LOWER, dtype=np.uint8)
_IS_WORD = np.zeros(256, dtype=bool)
_IS_WORD[0x30:0x3A] = _IS_WORD[0x61:0x7B] = _IS_WORD[0x80:] = True
_BASE = 0x9E3779B97F4A7C15
_STEP = np.uint64(0xD6E8FEB86659FD93)


@lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = pow(_BASE, -1, 1 << 64)
    return tuple(np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(n, x, dtype=np.uint64))]) for x in (_BASE, inverse))


class Words:
    """The words of many texts, held as offsets into their bytes, with a 64-bit hash of each."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.low = _LOWER[data]
        inside = _IS_WORD[self.low]
        n, self.texts = len(data), len(offsets) - 1
        first = np.zeros(n + 1, dtype=bool)
        first[offsets] = True
        before = np.concatenate([[False], inside[:-1]]) & ~first[:n] if n else inside
        after = np.concatenate([inside[1:], [False]]) & ~first[1:] if n else inside
        self.start = np.flatnonzero(inside & ~before)
        self.end = np.flatnonzero(inside & ~after) + 1
        self.text = np.searchsorted(offsets, self.start, side="right") - 1
        up, down = _powers(1 << max(21, int(n).bit_length()))
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((self.low.astype(np.uint64) + np.uint64(1)) * up[:n])])
        h = (sums[self.end] - sums[self.start]) * down[self.start]
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        self.hash = h ^ (h >> np.uint64(32))

    def grams(self, k: int, at: np.ndarray | None = None) -> np.ndarray:
        """Hash of the k words from each position (all positions, or those of `at`)."""
        if at is None:
            n = max(0, len(self.hash) - k + 1)
            part = lambda j: self.hash[j : j + n]
        else:
            part = lambda j: self.hash[at + j]
        h = part(0).copy()
        for j in range(1, k):
            h = h * _STEP + part(j)
        h ^= h >> np.uint64(31)
        return h * np.uint64(0x94D049BB133111EB)

    def whole(self, k: int) -> np.ndarray:
        """Whether the k words from each position belong to one text."""
        n = max(0, len(self.hash) - k + 1)
        return self.text[:n] == self.text[k - 1 : k - 1 + n]

    def string(self, at: int, k: int) -> bytes:
        return b" ".join(self.low[s:e].tobytes() for s, e in zip(self.start[at : at + k].tolist(), self.end[at : at + k].tolist(), strict=True))

    def fingerprints(self, gram: int, span: int) -> tuple[np.ndarray, np.ndarray]:
        """Positions and hashes that winnowing keeps: the least (rightmost of equals) of each span's grams."""
        h, many = self.grams(gram), span - gram + 1
        if len(h) < many:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        view = np.lib.stride_tricks.sliding_window_view(h, many)
        windows = np.flatnonzero(self.whole(span))
        best, where = view[:, many - 1].copy(), np.full(len(view), many - 1)
        for j in range(many - 2, -1, -1):
            less = view[:, j] < best
            best[less] = view[less, j]
            where[less] = j
        at = np.unique((np.arange(len(view)) + where)[windows])
        return at, h[at]


def _kinds(w: Words, gram: int, span: int, lengths: list[int]):
    """(length in words, positions, hashes) of the winnowed grams, then of all grams of each of the short lengths."""
    yield (gram, span, *w.fingerprints(gram, span))
    for k in lengths:
        at = np.flatnonzero(w.whole(k))
        yield k, k, at, w.grams(k, at)


def _under(h: np.ndarray, gram: int, span: int) -> np.ndarray:
    """Hashes of one kind of gram apart from those of the others."""
    return (h ^ np.uint64(span * 64 + gram)) * np.uint64(0x9FB21C651E98DF25)


_PRINT = "struct<print:bigint,span:int,at:int,left:int,words:string>"


def _scanner(gram: int, span: int, lengths: list[int], sieve, names: list[str], text: str, short: bool):
    """Batches to (columns of names, n_words, prints). short: texts under the span give the one gram of all their words."""

    def run(batches):
        table = None if sieve is None else sieve.value
        for batch in batches:
            count, rows, sizes = [], [], []
            for _, data, offsets in _texts(batch.column(batch.schema.get_field_index(text)).fill_null("")):
                w = Words(data, offsets)
                n = np.bincount(w.text, minlength=w.texts)
                begin = np.concatenate([[0], np.cumsum(n)])
                mine: list[list[tuple]] = [[] for _ in range(w.texts)]
                for size, reach, at, h in _kinds(w, gram, span, lengths):
                    if short and reach < span:
                        whole = n[w.text[at]] == size
                        at, h = at[whole], h[whole]
                    h = _under(h, size, reach)
                    if table is not None:
                        word = h >> np.uint64(64 - SIEVE_BITS)
                        kept = np.flatnonzero(table[(word >> np.uint64(6)).astype(np.int64)] >> (word & np.uint64(63)) & np.uint64(1))
                        at, h = at[kept], h[kept]
                    around = reach - size
                    for p, x in zip(at.tolist(), h.view(np.int64).tolist(), strict=True):
                        d = int(w.text[p])
                        low, high = max(begin[d], p - around), min(begin[d + 1], p + size + around)
                        mine[d].append((x, reach, p - begin[d], p - low, w.string(low, high - low)))
                count.append(n)
                sizes += map(len, mine)
                rows += [x for some in mine for x in some]
            cols = list(zip(*rows, strict=True)) or [()] * 5
            parts = pa.StructArray.from_arrays([pa.array(cols[0], pa.int64()), *(pa.array(c, pa.int32()) for c in cols[1:4]), pa.array([x.decode("utf-8", "replace") for x in cols[4]], pa.string())], names=["print", "span", "at", "left", "words"])
            prints = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), parts)
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in names), pa.array(np.concatenate(count) if count else np.zeros(0, np.int64), pa.int64()), prints], names=[*names, "n_words", "prints"])

    return run


def benchmark_prints(benchmark: DataFrame, item: str = "item_id", text: str = "text", gram: int = GRAM, span: int = SPAN) -> DataFrame:
    """print, span, item, left, words: the fingerprints of the benchmark, each once an item and surroundings."""
    rows = benchmark.select(F.coalesce(F.col(item).cast("string"), F.lit("null")).alias("item"), text_or_empty(text).alias("text")).distinct()
    found = arrow(rows, _scanner(gram, span, list(range(1, span)), None, ["item"], "text", True), f"item string, n_words long, prints array<{_PRINT}>")
    return found.select("item", F.explode("prints").alias("p")).select("p.print", "p.span", "item", "p.left", "p.words").distinct()


def _sieve(prints: DataFrame) -> np.ndarray:
    """2^SIEVE_BITS bits, those of the prints' first bits set; at most 2^(SIEVE_BITS - 6) words come to the driver."""
    word = F.shiftrightunsigned("print", 70 - SIEVE_BITS)
    bit = F.shiftrightunsigned("print", 64 - SIEVE_BITS).bitwiseAND(F.lit(63)).cast("int")
    rows = prints.select(word.alias("word"), F.call_function("shiftleft", F.lit(1).cast("long"), bit).alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("bits")).toArrow()
    table = np.zeros(1 << (SIEVE_BITS - 6), dtype=np.uint64)
    table[rows.column("word").to_numpy()] = rows.column("bits").to_numpy().view(np.uint64)
    return table


def _common_runs(met: DataFrame, gram: int, span: int) -> DataFrame:
    """key, text_id, item, start, end of the runs of words that a document's print and an item's have in common, if long enough.

    met: at, span, left, words of the document and their_left, their_words of the item.
    """
    size = F.when(F.col("span") == span, gram).otherwise(F.col("span"))
    rows = met.select("key", "text_id", "item", "at", "span", size.alias("size"), "left", "their_left", F.split("words", " ").alias("a"), F.split("their_words", " ").alias("b"))
    same = "aggregate(sequence(0, size - 1), true, (ok, j) -> ok and get(a, left + j) <=> get(b, their_left + j))"
    walk = "aggregate(sequence(1, {reach}), 0, (n, j) -> if(n = j - 1 and {a} = {b}, j, n))"
    before = walk.format(reach=span, a="get(a, left - j)", b="get(b, their_left - j)")
    after = walk.format(reach=span, a="get(a, left + size - 1 + j)", b="get(b, their_left + size - 1 + j)")
    rows = rows.where(F.expr(same)).withColumns({"before": F.expr(f"if(span = size, 0, {before})"), "after": F.expr(f"if(span = size, 0, {after})")})
    return rows.where("before + size + after >= span").select("key", "text_id", "item", (F.col("at") - F.col("before")).alias("start"), (F.col("at") + F.col("size") + F.col("after")).alias("end"))


def _covered(batches):
    """Per document the words covered by its ranges, and the runs that they form."""
    for batch in batches:
        hit, spans = [], []
        for ranges in batch.column(2).to_pylist():
            runs: list[list[int]] = []
            for r in sorted((x["start"], x["end"]) for x in ranges):
                if runs and r[0] <= runs[-1][1]:
                    runs[-1][1] = max(runs[-1][1], r[1])
                else:
                    runs.append(list(r))
            hit.append(sum(e - s for s, e in runs))
            spans.append([f"{s}:{e}" for s, e in runs])
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(hit, pa.int64()), batch.column(3), pa.array(spans, pa.list_(pa.string()))], names=["k", "t", "n_hit", "items", "spans"])


def _texts(column: pa.Array):
    """Slices of about SLICE_BYTES: (first row, bytes, offsets)."""
    column = column.cast(pa.large_string())
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(column.buffers()[2] or b"", dtype=np.uint8)
    row = 0
    while row < len(column):
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + SLICE_BYTES, side="right")) - 1)
        yield row, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def contamination(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", gram: int = GRAM, span: int = SPAN, salt: int = SALT) -> DataFrame:
    """Per document: key, text_id (hash of the text), n_words, n_hit, n_items, items (sorted), spans (hit word runs as start:end)."""
    kind = docs.schema[key].dataType.simpleString()
    theirs = cut(benchmark_prints(benchmark, item, item_text, gram, span))
    lengths = sorted(r[0] for r in theirs.select("span").distinct().collect() if r[0] < span)  # of 13 values at most
    sieve = docs.sparkSession.sparkContext.broadcast(_sieve(theirs))
    rows = docs.select(F.col(key).alias("key"), F.xxhash64(text_or_empty(text)).alias("text_id"), F.col(text).alias("text"))
    found = cut(arrow(rows, _scanner(gram, span, lengths, sieve, ["key", "text_id"], "text", False), f"key {kind}, text_id long, n_words long, prints array<{_PRINT}>"))
    # repeated rows have equal prints, once is enough
    mine = found.where(F.size("prints") > 0).select("key", "text_id", F.explode("prints").alias("p")).select("key", "text_id", "p.*").distinct()
    mine = mine.withColumn("salt", F.pmod(F.xxhash64("key", "text_id", "at"), F.lit(salt)).cast("int"))
    salted = theirs.withColumnsRenamed({"left": "their_left", "words": "their_words"}).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    runs = _common_runs(mine.join(salted, ["print", "span", "salt"]), gram, span)
    per = runs.groupBy(F.col("key").alias("k"), F.col("text_id").alias("t")).agg(F.collect_set(F.struct("start", "end")).alias("ranges"), F.array_sort(F.collect_set("item")).alias("items"))
    hits = arrow(per, _covered, f"k {kind}, t long, n_hit long, items array<string>, spans array<string>")
    none = F.array().cast("array<string>")
    out = found.select("key", "text_id", "n_words").join(hits, F.col("key").eqNullSafe(F.col("k")) & (F.col("text_id") == F.col("t")), "left")
    return out.select(
        F.col("key").alias(key), "text_id", "n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"),
        F.coalesce("items", none).alias("items"), F.coalesce("spans", none).alias("spans"),
    )


def clean(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The rows of docs that aren't contaminated, as they are. Texts are shuffled only where more than BROADCAST_ROWS rows go."""
    bad = cut(contamination(docs, benchmark, key, text, **options).where(is_contaminated()).select(F.col(key).alias("__bad_key"), F.col("text_id").alias("__bad_text")).distinct())
    bad = F.broadcast(bad) if bad.count() <= BROADCAST_ROWS else bad
    return docs.join(bad, F.col(key).eqNullSafe(F.col("__bad_key")) & (F.xxhash64(text_or_empty(text)) == F.col("__bad_text")), "left_anti")


def is_contaminated():
    return (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))


def digest(found: DataFrame, key: str = "doc_id") -> DataFrame:
    return found.select(key, "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), is_contaminated().alias("contaminated"))


def sha_of(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
