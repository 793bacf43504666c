"""Document scores by masked pseudo-likelihood.

The probability of a token is that of its class between the classes of its two neighbours, times that of the word within
its class. A document's score is the sum of the logarithms of these conditional probabilities.

Classes (the most frequent words one by one, all others by their ending) are predicted by a small network (two embeddings,
one hidden layer, softmax) that numpy trains. Its training set, the counts of (left, token, right) of every document, has
CLASSES^3 cells at most, and so has the trained network, which workers look up.

Words within a class have their share of the class's tokens in the whole corpus. These counts cover every word there is, so
they grow with the corpus and stay a distributed table. Workers hold at most LOOKUP words, the most frequent ones, and the other words of
each document meet the table in a join; no word is left out, and no word of the join is frequent.

Defined results: null text is empty; a text without words has score 0 and mean 0; repeated rows stay repeated; equal counts
rank by word; an empty corpus gives a uniform network; words that the counts lack pass for words seen once; other columns
are not read.
"""

from __future__ import annotations

import zlib
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow, cut

CLASSES = 128
ENDINGS = 32  # of the classes; they hold the words outside the vocabulary
HIDDEN, STEPS, RATE = 24, 160, 0.03
EDGE = 0
LOOKUP = 50_000  # words whose counts every worker holds
_FLUSH_WORDS = 100_000
_FLUSH_TOKENS = 1 << 18
_KEPT_WORDS = 100_000


def words_of(text: str | None) -> list[str]:
    return (text or "").lower().split()


class Numbers(dict):
    """word -> class; words outside the vocabulary are kept as they come, up to a bound."""

    def __init__(self, vocabulary: list[str], classes: int = CLASSES, endings: int = ENDINGS):
        super().__init__((w, i + 1) for i, w in enumerate(vocabulary))
        self.known, self.first, self.endings = len(vocabulary), classes - endings, endings

    def __missing__(self, word: str) -> int:
        n = self.first + zlib.crc32(word[-2:].encode("utf-8", "surrogatepass")) % self.endings
        if len(self) > _KEPT_WORDS:
            for w in list(self)[self.known :]:
                del self[w]
        self[word] = n
        return n


def word_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """word, n of every word of all documents."""

    def run(batches):
        counts: Counter[str] = Counter()

        def out():
            rows = pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array(list(counts.values()), pa.int64())], names=["word", "n"])
            counts.clear()
            return rows

        for batch in batches:
            for t in batch.column(0):
                counts.update(words_of(t.as_py()))
                if len(counts) > _FLUSH_WORDS:
                    yield out()
        yield out()

    each = arrow(docs.select(text), run, "word string, n long")
    # each task sends a word once or a few times, so there is nothing to gain from summing before the shuffle
    return each.repartition("word").groupBy("word").agg(F.sum("n").alias("n"))


def most_frequent(counted: DataFrame, size: int) -> list[tuple[str, int]]:
    return [(r.word, r.n) for r in counted.orderBy(F.desc("n"), "word").limit(size).collect()]


def at_most(counted: DataFrame, size: int) -> list[tuple[str, int]]:
    """The words above the least count that leaves no more than `size` of them; a sorted limit would send that many a partition."""
    left, least = size, None
    for n, words in sorted(((r.n, r["count"]) for r in counted.groupBy("n").count().collect()), reverse=True):
        left -= words
        if left < 0:
            break
        least = n
    return [] if least is None else [(r.word, r.n) for r in counted.where(F.col("n") >= least).collect()]


def vocabulary(docs: DataFrame, text: str = "text", size: int = CLASSES - ENDINGS - 1) -> list[str]:
    """The most frequent words of all documents, which are classes of their own; size is fixed."""
    return [w for w, _ in most_frequent(word_counts(docs, text), size)]


def _codes(numbers: Numbers, texts, classes: int) -> tuple[np.ndarray, np.ndarray]:
    """The codes of (left, token, right) of every token, and how many tokens each text has."""
    ids, sizes = [EDGE], []
    for t in texts:
        words = words_of(t.as_py())
        sizes.append(len(words))
        ids += [numbers[w] for w in words]
        ids.append(EDGE)
    a = np.array(ids, dtype=np.int64)
    token = np.flatnonzero(a != EDGE)
    return (a[token - 1] * classes + a[token]) * classes + a[token + 1], np.array(sizes, dtype=np.int64)


def counts(docs: DataFrame, words: list[str], text: str = "text", classes: int = CLASSES, endings: int = ENDINGS) -> DataFrame:
    """code, n of (left, token, right) over all documents: at most classes^3 rows."""

    def run(batches):
        numbers, total, wait, held = Numbers(words, classes, endings), np.zeros(classes**3, dtype=np.int64), [], 0
        for batch in batches:
            for at in range(0, len(batch), 200):
                code, _ = _codes(numbers, batch.column(0).slice(at, 200), classes)
                wait.append(code)
                held += len(code)
                if held > _FLUSH_TOKENS:
                    total += np.bincount(np.concatenate(wait), minlength=classes**3)
                    wait, held = [], 0
        if held:
            total += np.bincount(np.concatenate(wait), minlength=classes**3)
        seen = np.flatnonzero(total)
        for at in range(0, len(seen), 50_000):
            part = seen[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), pa.array(total[part])], names=["code", "n"])

    return arrow(docs.select(text), run, "code int, n long").repartition("code").groupBy("code").agg(F.sum("n").alias("n"))


@dataclass
class Network:
    left: np.ndarray
    right: np.ndarray
    hidden: np.ndarray
    out: np.ndarray
    bias: np.ndarray
    totals: np.ndarray | None = None  # tokens of each class in the training set

    def parameters(self) -> list[np.ndarray]:
        return [self.left, self.right, self.hidden, self.out, self.bias]

    def log_probabilities(self, l: np.ndarray, r: np.ndarray) -> np.ndarray:  # noqa: E741
        logits = np.tanh(self.left[l] + self.right[r] + self.hidden) @ self.out + self.bias
        logits -= logits.max(1, keepdims=True)
        return logits - np.log(np.exp(logits).sum(1, keepdims=True))

    def table(self) -> np.ndarray:
        """log P(token | left, right), indexed like the codes."""
        n = len(self.bias)
        out = np.empty((n, n, n), dtype=np.float32)
        for i in range(n):
            out[i] = self.log_probabilities(np.full(n, i), np.arange(n)).T
        return out.ravel()


def loss_and_gradient(net: Network, l: np.ndarray, r: np.ndarray, target: np.ndarray) -> tuple[float, list[np.ndarray]]:  # noqa: E741
    """target: weight of each token in each context; the weights sum to 1."""
    h = np.tanh(net.left[l] + net.right[r] + net.hidden)
    logits = h @ net.out + net.bias
    logits -= logits.max(1, keepdims=True)
    p = np.exp(logits)
    norm = p.sum(1, keepdims=True)
    loss = -float((target * (logits - np.log(norm))).sum())
    d = p / norm * target.sum(1, keepdims=True) - target
    dh = d @ net.out.T * (1 - h * h)
    gl, gr = np.zeros_like(net.left), np.zeros_like(net.right)
    np.add.at(gl, l, dh)
    np.add.at(gr, r, dh)
    return loss, [gl, gr, dh.sum(0), h.T @ d, d.sum(0)]


def train(code: np.ndarray, n: np.ndarray, classes: int = CLASSES, hidden: int = HIDDEN, steps: int = STEPS, rate: float = RATE, seed: int = 7) -> Network:
    rng = np.random.default_rng(seed)
    f = np.float32
    net = Network(*(rng.normal(0, 0.1, s).astype(f) for s in ((classes, hidden), (classes, hidden), (hidden,), (hidden, classes))), np.zeros(classes, dtype=f), np.zeros(classes))
    if not len(code):
        net.out[:] = 0
        return net
    left, token, right = code // classes**2, code // classes % classes, code % classes
    context, at = np.unique(left * classes + right, return_inverse=True)
    net.totals = np.bincount(token, n, classes)
    target = np.zeros((len(context), classes), dtype=f)
    target[at, token] = n / n.sum()
    l, r = context // classes, context % classes  # noqa: E741
    net.bias[:] = np.log((net.totals + 0.5) / (n.sum() + 0.5 * classes))
    first, second = ([np.zeros_like(x) for x in net.parameters()] for _ in range(2))
    for step in range(1, steps + 1):
        _, gradient = loss_and_gradient(net, l, r, target)
        for x, g, a, b in zip(net.parameters(), gradient, first, second, strict=True):
            a += 0.1 * (g - a)
            b += 0.01 * (g * g - b)
            x -= (rate * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.99**step)) + 1e-8)).astype(f)
    return net


def fit(docs: DataFrame, text: str = "text", words: list[str] | None = None) -> tuple[list[str], Network]:
    words = vocabulary(docs, text) if words is None else words
    rows = counts(docs, words, text).toArrow().sort_by("code")
    return words, train(rows.column("code").to_numpy().astype(np.int64), rows.column("n").to_numpy().astype(np.float64))


def scored(docs: DataFrame, words: list[str], net: Network, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_tokens, score (sum of the log-probabilities of the tokens' classes) and mean_score."""
    kind = docs.schema[key].dataType.simpleString()
    classes = len(net.bias)
    table = docs.sparkSession.sparkContext.broadcast(net.table())

    def run(batches):
        numbers, logp = Numbers(words, classes, ENDINGS), table.value
        for batch in batches:
            sizes, sums = [], []
            for at in range(0, len(batch), 200):
                code, size = _codes(numbers, batch.column(1).slice(at, 200), classes)
                sizes.append(size)
                sums.append(np.bincount(np.repeat(np.arange(len(size)), size), logp[code].astype(np.float64), len(size)))
            size, total = (np.concatenate(x) if x else np.zeros(0, t) for x, t in ((sizes, np.int64), (sums, np.float64)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(size, pa.int64()), pa.array(total, pa.float64()), pa.array(total / np.maximum(size, 1), pa.float64())], names=[key, "n_tokens", "score", "mean_score"])

    return arrow(docs.select(key, text), run, f"`{key}` {kind}, n_tokens long, score double, mean_score double")


def token_scored(docs: DataFrame, key: str = "doc_id", text: str = "text", lookup: int = LOOKUP) -> DataFrame:
    """key, n_tokens, score (sum of the tokens' log-probabilities) and mean_score; docs are the corpus as well."""
    counted = cut(word_counts(docs, text))
    words, net = fit(docs, text, [w for w, _ in most_frequent(counted, CLASSES - ENDINGS - 1)])
    return by_words(docs, words, net, counted, at_most(counted, lookup), key, text)


def by_words(docs: DataFrame, words: list[str], net: Network, counted: DataFrame, top: list[tuple[str, int]], key: str = "doc_id", text: str = "text") -> DataFrame:
    """Scores of classes and of words within them. counted (word, n): all words; top: those that workers look up."""
    kind = docs.schema[key].dataType.simpleString()
    classes = len(net.bias)
    table = docs.sparkSession.sparkContext.broadcast((net.table(), np.log(np.maximum(net.totals, 1)), {w: float(np.log(n)) for w, n in top}))

    def run(batches):
        numbers, (logp, log_totals, known) = Numbers(words, classes, ENDINGS), table.value
        row = TaskContext.get().partitionId() << 40
        for batch in batches:
            for at in range(0, len(batch), 200):
                keys, texts = batch.column(0).slice(at, 200), batch.column(1).slice(at, 200)
                code, size = _codes(numbers, texts, classes)
                each = logp[code] - log_totals[code // classes % classes]
                score = np.bincount(np.repeat(np.arange(len(size)), size), each, len(size)).astype(np.float64)  # integers where no text has words
                rest, owner, times = [], [], []
                for i, t in enumerate(texts):
                    for w, m in Counter(words_of(t.as_py())).items():
                        x = known.get(w)
                        if x is None:
                            rest.append(w)
                            owner.append(row + i)
                            times.append(m)
                        else:
                            score[i] += m * x
                rows, none = np.arange(row, row + len(size)), len(rest)
                row += len(size)
                # a space can't be in a word: documents' own rows meet no word, and no common key
                columns = [
                    pa.concat_arrays([pa.array([f" {r}" for r in rows], pa.string()), pa.array(rest, pa.string())]), pa.array(np.concatenate([rows, np.array(owner, dtype=np.int64)])), pa.array([0] * len(rows) + times, pa.int64()),
                    pa.concat_arrays([keys, pa.nulls(none, keys.type)]), pa.concat_arrays([pa.array(size), pa.nulls(none, pa.int64())]), pa.concat_arrays([pa.array(score), pa.nulls(none, pa.float64())]),
                ]
                yield pa.RecordBatch.from_arrays(columns, names=["word", "row", "times", "key", "n_tokens", "of_classes"])

    rows = arrow(docs.select(key, text), run, f"word string, row long, times long, key {kind}, n_tokens long, of_classes double")
    # the logarithm of 1 is 0, so words seen once need no partner
    both = rows.join(counted.where("n > 1").select("word", F.log("n").alias("log_n")), "word", "left")
    total = F.sum(F.coalesce("of_classes", F.lit(0.0)) + F.coalesce(F.col("times") * F.col("log_n"), F.lit(0.0)))
    out = both.groupBy("row").agg(F.first("key", True).alias(key), F.max("n_tokens").alias("n_tokens"), total.alias("score"))
    return out.select(key, "n_tokens", "score", (F.col("score") / F.greatest("n_tokens", F.lit(1))).alias("mean_score"))
