"""Quality classifier: histogram gradient-boosted trees over statistics of a document's text.

Statistics are counted from bytes, words and lines of the whole text. Training cuts each statistic into at most BINS
bins, sums gradients and curvatures per bin, and splits where the second-order gain is largest; trees are complete to
DEPTH, so a forest is three arrays (feature, threshold, leaf value) that numpy walks for all rows of a batch at once.

Labels: at most MAX_TRAIN labelled documents, those whose id has the smallest hash, train (a documented bound). They are
found by a broadcast of their ids, whose number that bound limits; documents are never shuffled.

Defined results: null text is empty and gets a score like any other; without labels every score is 0.5; an id with
several labels trains with each; null labels don't train; repeated rows stay repeated; other columns are not read.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow

MAX_TRAIN = 24_000
BINS, DEPTH, TREES, RATE, L2 = 64, 4, 120, 0.12, 2.0
THRESHOLD = 0.7
MIN_CHILD = 8.0

_CLASSES = {
    "upper": range(65, 91), "lower": range(97, 123), "digit": range(48, 58), "space": (32, 9), "stop": b".", "comma": b",", "bang": b"!", "query": b"?",
    "hash": b"#", "money": b"$", "percent": b"%", "amp": b"&", "star": b"*", "pipe": b"|", "at": b"@", "slash": b"/", "colon": b":;", "quote": b"\"'", "bracket": b"()[]{}<>",
    "dash": b"-_", "equal": b"=+~^`\\", "control": [*range(9), *range(11, 32), 127], "high": range(128, 256),
}
_TABLE = np.zeros((256, len(_CLASSES)))
for _i, _set in enumerate(_CLASSES.values()):
    _TABLE[list(_set), _i] = 1
NAMES = (
    "log_bytes", "log_words", "log_lines", *(f"share_{c}" for c in _CLASSES), "entropy", "word_length", "long_words", "distinct_words", "top_word", "capital_words", "shouted_words", "symbol_words",
    "line_length", "longest_line", "repeated_lines", "repeated_line_bytes", "stopped_lines", "repeated_pairs", "short_words", "digit_words", "distinct_bytes",
)


def statistics(text: str | None) -> list[float]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    n = max(1, len(raw))
    counts = np.bincount(np.frombuffer(raw, dtype=np.uint8), minlength=256)
    share = counts @ _TABLE / n
    p = counts[counts > 0] / n
    words = raw.split()
    m = max(1, len(words))
    seen: dict[bytes, int] = {}
    for w in words:
        seen[w] = seen.get(w, 0) + 1
    lines = [x for x in (y.strip() for y in raw.split(b"\n")) if x]
    k = max(1, len(lines))
    once = set(lines)
    pairs = len(set(zip(words, words[1:], strict=False)))
    letters = sum(map(len, words))
    return [
        np.log1p(len(raw)), np.log1p(len(words)), np.log1p(len(lines)), *share.tolist(), float(-(p * np.log2(p)).sum()) if len(p) else 0.0,
        letters / m, sum(len(w) > 12 for w in words) / m, len(seen) / m, max(seen.values(), default=0) / m,
        sum(w[:1].isupper() for w in words) / m, sum(w.isupper() and len(w) > 1 for w in words) / m, sum(not w[-1:].isalnum() and w[-1] < 128 and w[-1:] not in b".,?\"')" for w in words) / m,
        len(raw) / k, max(map(len, lines), default=0) / n, 1 - len(once) / k, 1 - sum(map(len, once)) / max(1, sum(map(len, lines))),
        sum(x[-1:] in b".?!\"'" for x in lines) / k, 1 - (pairs / (m - 1) if m > 1 else 1), sum(len(w) < 4 for w in words) / m, sum(w[:1].isdigit() for w in words) / m, float((counts > 0).sum()),
    ]


@dataclass
class Forest:
    """feature, threshold: (trees, 2^depth - 1), nodes in breadth order; leaf: (trees, 2^depth)."""

    feature: np.ndarray
    threshold: np.ndarray
    leaf: np.ndarray
    base: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        depth = int(np.log2(self.leaf.shape[1]))
        for f, t, leaf in zip(self.feature, self.threshold, self.leaf, strict=True):
            node = np.zeros(len(x), dtype=np.int64)
            for _ in range(depth):
                node = 2 * node + 1 + (x[rows, f[node]] > t[node])
            out += leaf[node - (len(leaf) - 1)]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.margin(x)))


def train(x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = DEPTH, bins: int = BINS, rate: float = RATE, l2: float = L2) -> Forest:
    inner, ends = (1 << depth) - 1, 1 << depth
    if not len(y):
        return Forest(np.zeros((0, inner), np.int64), np.zeros((0, inner)), np.zeros((0, ends)), 0.0)
    n, width = x.shape
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1], method="lower")) for j in range(width)]
    binned = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)], axis=1)  # bin b: x <= cuts[b]
    prior = (y.sum() + 0.5) / (n + 1)
    base = float(np.log(prior / (1 - prior)))
    margin = np.full(n, base)
    out = Forest(np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf), np.zeros((trees, ends)), base)
    flat = binned + np.arange(width) * bins
    for t in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = p - y, p * (1 - p)
        node = np.zeros(n, dtype=np.int64)
        for level in range(depth):
            first, many = (1 << level) - 1, 1 << level
            cell = (flat + ((node - first) * width * bins)[:, None]).ravel()
            size = many * width * bins
            sums = [np.bincount(cell, np.repeat(v, width), size).reshape(many, width, bins).cumsum(2) for v in (g, h)]
            left_g, left_h = sums
            all_g, all_h = left_g[:, :1, -1:], left_h[:, :1, -1:]
            gain = left_g**2 / (left_h + l2) + (all_g - left_g) ** 2 / (all_h - left_h + l2) - all_g**2 / (all_h + l2)
            small = MIN_CHILD * 0.05
            gain[(left_h < small) | (all_h - left_h < small)] = 0
            best = gain.reshape(many, -1).argmax(1)
            for i, b in enumerate(best.tolist()):
                j, cut = divmod(b, bins)
                if gain[i, j, cut] > 1e-9 and cut < len(cuts[j]):
                    out.feature[t, first + i], out.threshold[t, first + i] = j, cuts[j][cut]
            node = 2 * node + 1 + (x[np.arange(n), out.feature[t, node]] > out.threshold[t, node])
        at = node - inner
        leaf = -rate * np.bincount(at, g, ends) / (np.bincount(at, h, ends) + l2)
        out.leaf[t] = leaf
        margin += leaf[at]
    return out


def held_out(key: str = "doc_id"):
    return F.crc32(F.col(key).cast("string").cast("binary")) % 4 == 2


def _measured(docs: DataFrame, key: str, text: str) -> DataFrame:
    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([statistics(t.as_py()) for t in batch.column(1)], pa.list_(pa.float64()))], names=["k", "x"])

    return arrow(docs.select(F.col(key).alias("k"), text), run, f"k {docs.schema[key].dataType.simpleString()}, x array<double>")


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", max_train: int = MAX_TRAIN, train_on=None) -> Forest:
    usable = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull() & (~held_out(key) if train_on is None else train_on))
    chosen = usable.select(F.col(key).alias("l"), F.col(label).cast("int").alias("y")).orderBy(F.xxhash64("l"), "l", "y").limit(max_train)
    ids = [(r.l, r.y) for r in chosen.collect()]
    by: dict = {}
    for k, y in ids:
        by.setdefault(k, []).append(y)
    if not by:
        return train(np.zeros((0, len(NAMES))), np.zeros(0))
    small = docs.sparkSession.createDataFrame([(k,) for k in by], f"l {docs.schema[key].dataType.simpleString()}")
    rows = _measured(docs.select(key, text).join(F.broadcast(small.withColumnRenamed("l", key)), key, "left_semi"), key, text).collect()
    rows.sort(key=lambda r: (r.k, r.x))
    x = [(r.x, y) for r in rows for y in by[r.k]]
    if not x:
        return train(np.zeros((0, len(NAMES))), np.zeros(0))
    return train(np.array([a for a, _ in x]), np.array([b for _, b in x], dtype=float))


def scored(docs: DataFrame, forest: Forest, key: str = "doc_id", text: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """key, the columns of `carry`, and score. `carry` may name the text itself, so that a filter needs no join."""
    names = list(dict.fromkeys([key, *carry]))
    typed = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in names)
    held = docs.sparkSession.sparkContext.broadcast(forest)

    def run(batches):
        for batch in batches:
            x = np.array([statistics(t.as_py()) for t in batch.column(batch.schema.get_field_index(text))]).reshape(-1, len(NAMES))
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in names), pa.array(held.value.score(x), pa.float64())], names=[*names, "score"])

    return arrow(docs.select(*dict.fromkeys([*names, text])), run, f"{typed}, score double")


def predicted():
    return (F.col("score") >= THRESHOLD).cast("int")


def is_held_out(doc_id) -> bool:
    return zlib.crc32(str(doc_id).encode()) % 4 == 2


def auc(score: np.ndarray, y: np.ndarray) -> float:
    order = np.argsort(score, kind="stable")
    s, rank = score[order], np.empty(len(score))
    _, first, count = np.unique(s, return_index=True, return_counts=True)
    rank[order] = np.repeat(first + (count + 1) / 2, count)
    pos = y == 1
    return float((rank[pos].sum() - pos.sum() * (pos.sum() + 1) / 2) / max(1, pos.sum() * (~pos).sum()))
