"""Quality rules with a hashed n-gram logistic regression (operator 10).

Counts of a text come first: words, their characters, symbols, repeated lines, words in repeated three-word windows; two
fixed limits on them reject a document (``base_failed``). A logistic regression over hashed word unigrams, word bigrams and
character trigrams, trained on a bounded sample of labelled rows and calibrated on rows kept from its training, judges the
rest: a document stays if its calibrated probability of good quality reaches ``THRESHOLD``.

Defined results: null or empty text has no words and fails; without labels of both kinds the model has no say; a null or
repeated label row counts as it stands; an empty table gives an empty result; further columns of the input are ignored. Equal rows get equal
results. A very long text or word counts to its end: all of a word's trigrams are hashed.
"""

from __future__ import annotations

import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import lean, slices

#: Labelled rows of each kind that the model is fitted on at most, in the order of a hash of their ids.
TRAIN_ROWS = 800
#: Longer texts are not used for fitting, here and in the other classifiers: what comes to the driver is bounded in bytes too.
TRAIN_CHARS = 50_000
BUCKETS = 1 << 16
THRESHOLD = 0.3
MIN_WORDS, REPEAT_PERCENT = 50, 50
SYMBOLS = "#*$%&|<>"
BLANKS = " \t\n\x0b\x0c\r"
#: Bytes of a worker's table of words.
TABLE_BYTES = 48 << 20
MIX = 0x9E3779B1


class WordTable(dict):
    """word -> number; per number the word's hash and its share of the score (unigram and character trigrams)."""

    def __init__(self, weights: np.ndarray | None):
        super().__init__()
        self.model, self.hashes, self.scores, self.held = weights, array("I"), array("d"), 0

    def __missing__(self, word: bytes) -> int:
        out = self[word] = len(self.hashes)
        self.held += 180 + len(word)
        self.hashes.append(zlib.crc32(word))
        self.scores.append(0.0 if self.model is None else float(self.model[word_features(word)].sum()))
        return out

    def fresh(self) -> None:
        if self.held > TABLE_BYTES:
            self.clear()
            self.held = 0
            self.hashes, self.scores = array("I"), array("d")


def word_features(word: bytes) -> list[int]:
    crc, edged = zlib.crc32, b"<" + word + b">"
    return [crc(word) % BUCKETS, *(crc(edged[i : i + 3], 7) % BUCKETS for i in range(len(edged) - 2))]


def bigram_features(hashes: np.ndarray) -> np.ndarray:
    h = hashes.astype(np.uint64)
    return ((h[:-1] * np.uint64(MIX) + h[1:]) >> np.uint64(7)) % np.uint64(BUCKETS)


def repeat_words(ids: np.ndarray, kinds: int) -> int:
    """Words in three-word windows that occur twice or more."""
    if len(ids) < 4:
        return 0
    if kinds > 1 << 20:  # else three numbers fit 63 bits
        ids = np.unique(ids, return_inverse=True)[1]
        kinds = int(ids.max()) + 1
        first = np.unique(ids[:-1] * kinds + ids[1:], return_inverse=True)[1]
        keys = first[:-1] * kinds + ids[2:]
    else:
        keys = (ids[:-2] * kinds + ids[1:-1]) * kinds + ids[2:]
    order = np.argsort(keys, kind="stable")
    same = keys[order[1:]] == keys[order[:-1]]
    again = np.zeros(len(keys), bool)
    again[order[1:][same]] = True
    again[order[:-1][same]] = True
    hit = np.zeros(len(ids), bool)
    for k in range(3):
        hit[k : k + len(keys)] |= again
    return int(hit.sum())


def dup_lines(text: str) -> int:
    lines = [x for x in text.split("\n") if x.strip(BLANKS)]
    return len(lines) - len(set(lines))


def measures(text: str, words: WordTable) -> tuple[tuple[int, ...], np.ndarray]:
    found = text.encode().split()
    ids = np.fromiter(map(words.__getitem__, found), np.int64, len(found))
    counts = (len(found), len(text) - sum(map(text.count, BLANKS)), sum(map(text.count, SYMBOLS)), dup_lines(text), repeat_words(ids, len(words)))
    return counts, ids


def fails(n_words: int, n_repeat: int) -> bool:
    return n_words < MIN_WORDS or 100 * n_repeat > REPEAT_PERCENT * n_words


class QualityModel:
    """Weights over buckets and the calibration (slope, offset) of the score."""

    def __init__(self, weights: np.ndarray, bias: float, slope: float = 1.0, offset: float = 0.0):
        self.weights, self.bias, self.slope, self.offset = weights, bias, slope, offset

    def probability(self, ids: np.ndarray, words: WordTable) -> float:
        if not len(ids):
            return 0.0
        hashes, scores = np.array(words.hashes, np.uint32)[ids], np.array(words.scores)[ids]
        return self.of_score(self.score(hashes, scores.sum()))

    def score(self, hashes: np.ndarray, word_sum: float) -> float:
        return self.bias + (word_sum + self.weights[bigram_features(hashes)].sum()) / len(hashes)

    def of_score(self, score: float) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * score + self.offset, -60, 60))))


def newton_line(score: np.ndarray, y: np.ndarray, turns: int = 60) -> tuple[float, float]:
    """Slope and offset of a logistic curve through scores, with the smoothed targets of Platt's method."""
    good, bad = y.sum(), (1 - y).sum()
    target = np.where(y > 0, (good + 1) / (good + 2), 1 / (bad + 2))
    x, w = np.stack([score, np.ones_like(score)], 1), np.array([1.0, 0.0])
    for _ in range(turns):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
        hess = (x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(2)
        move = np.linalg.solve(hess, x.T @ (p - target) + 1e-2 * (w - [1, 0]))
        w = w - np.clip(move, -1, 1)
    return float(max(w[0], 1e-3)), float(w[1])


def fit_quality(rows: list[tuple[str | None, int]], turns: int = 60, rate: float = 0.4) -> QualityModel | None:
    """Fits on three quarters of (text, label), calibrates on the rest."""
    rows = [(t, y) for t, y in rows if t and t.split() and y in (0, 1)]
    if len({y for _, y in rows}) < 2:
        return None
    indices, values, lengths = [], [], []
    for text, _ in rows:
        found = text.encode().split()
        table = WordTable(None)
        ids = np.fromiter(map(table.__getitem__, found), np.int64, len(found))
        n = np.bincount(ids, minlength=len(table))
        features = [word_features(w) for w in table]
        flat = np.array([f for x in features for f in x])
        weight = np.repeat(n, [len(x) for x in features]).astype(float)
        h = np.array(table.hashes, np.uint32)[ids]
        flat = np.concatenate([flat, bigram_features(h).astype(np.int64)])
        weight = np.concatenate([weight, np.ones(max(0, len(ids) - 1))]) / len(ids)
        keys, place = np.unique(flat, return_inverse=True)
        indices.append(keys.astype(np.int32))
        values.append(np.bincount(place, weight).astype(np.float32))
        lengths.append(len(keys))
    y = np.array([r[1] for r in rows], float)
    held = np.arange(len(rows)) % 4 == 3
    if len(set(y[held])) < 2 or len(set(y[~held])) < 2:
        held[:] = False
    index, value, owner = np.concatenate(indices), np.concatenate(values), np.repeat(np.arange(len(rows)), lengths)
    weights, bias = np.zeros(BUCKETS), 0.0
    moment, size, bias_size = np.zeros(BUCKETS), np.full(BUCKETS, 1e-8), 1e-8
    balance = np.where(y > 0, 0.5 / max(1, y[~held].sum()), 0.5 / max(1, (1 - y[~held]).sum())) * ~held
    for turn in range(turns):
        score = np.bincount(owner, weights[index] * value, len(rows)) + bias
        slope = (1 / (1 + np.exp(-score)) - y) * balance
        grad = np.bincount(index, slope[owner] * value, BUCKETS) + 1e-6 * weights
        moment = 0.9 * moment + 0.1 * grad
        size = 0.99 * size + 0.01 * grad**2
        weights -= rate * (moment / (1 - 0.9 ** (turn + 1))) / (np.sqrt(size / (1 - 0.99 ** (turn + 1))) + 1e-6)
        g = slope.sum()
        bias_size = 0.99 * bias_size + 0.01 * g * g
        bias -= rate * g / (np.sqrt(bias_size / (1 - 0.99 ** (turn + 1))) + 1e-6)
    score = np.bincount(owner, weights[index] * value, len(rows)) + bias
    use = held if held.any() else ~held
    return QualityModel(weights, bias, *newton_line(score[use], y[use]))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, most: int, where: Column | None = None, id_col: str = "doc_id") -> list[tuple[str | None, int]]:
    """(text, label) of at most ``most`` labelled rows of each kind, in the order of a hash of their ids; texts beyond ``TRAIN_CHARS`` are left out."""
    chosen = None
    for kind in (0, 1):
        part = labels.filter(F.col(label) == kind)
        part = (part.filter(where) if where is not None else part).select(id_col, F.col(label).alias("label")).orderBy(F.xxhash64(id_col), id_col).limit(most)
        chosen = part if chosen is None else chosen.union(part)
    # 2 * most rows at most: a proven bound
    joined = docs.select(id_col, "text").filter(F.length("text") <= TRAIN_CHARS).join(F.broadcast(chosen), id_col)
    best = joined.groupBy(id_col, "label").agg(F.min("text").alias("text"))
    return [(r.text, r.label) for r in best.orderBy(F.xxhash64(id_col), id_col, "label").collect()]


def quality_verdicts(spark: SparkSession, docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", passthrough: list[str] | None = None, train_docs: DataFrame | None = None) -> DataFrame:
    """(id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, quality, kept) of every row.

    ``passthrough`` names columns to carry along instead of the id alone.
    """
    model = fit_quality(labelled_sample(docs if train_docs is None else train_docs, labels, "quality", TRAIN_ROWS, id_col=id_col))
    shared = spark.sparkContext.broadcast(model)
    carried = passthrough or [id_col]
    out = [docs.schema[c] for c in carried]
    measured = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        words = WordTable(own.weights if own else None)
        for batch in batches:
            for part in slices(batch, batch.num_columns - 1):
                words.fresh()
                texts = [t or "" for t in part.column(part.num_columns - 1).to_pylist()]
                found = [measures(t, words) for t in texts]
                hashes, scores = np.array(words.hashes, np.uint32), np.array(words.scores)
                chance = [own.of_score(own.score(hashes[ids], scores[ids].sum())) if own and len(ids) else float(bool(len(ids))) for _, ids in found]
                failed = [fails(c[0], c[4]) for c, _ in found]
                yield pa.RecordBatch.from_arrays(
                    [*part.columns[:-1], *(pa.array([c[i] for c, _ in found], pa.int64()) for i in range(5)), pa.array(failed, pa.bool_()), pa.array(chance, pa.float64()), pa.array([not f and p >= THRESHOLD for f, p in zip(failed, chance, strict=True)], pa.bool_())],
                    [*carried, *measured, "base_failed", "quality", "kept"],
                )

    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in out), *(f"{m} long" for m in measured), "base_failed boolean, quality double, kept boolean"])
    return docs.select(*carried, F.col("text").alias("__text")).mapInArrow(run, schema)
