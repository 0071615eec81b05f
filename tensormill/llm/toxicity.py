"""Toxicity by a bidirectional gated recurrent network with attention pooling (operator 5).

Inputs of a word are an embedding of the word, if training saw it often enough, and the mean embedding of its hashed
character n-grams. Two gated recurrent layers read a window in both directions, attention pools their states, a logistic
unit scores the window. All overlapping windows of a text are scored; the largest score is the text's. Training in numpy
on a bounded sample of labelled rows treats a text as a bag of windows: the window with the largest score learns the label.
A quarter of the sample is kept for calibrating the largest scores.

Defined results: a text without words (null, empty, only signs) gets the score of a bag without evidence, the model's
prior, which is below 0.5; without labels of both kinds every score is 0; rows that repeat are scored each by itself;
further columns of the input are ignored; an empty table gives an empty result. Of equal scores of windows any stands for all. A very long text is
scored window by window to its end; a long run of letters is read in overlapping pieces.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import lean, slices
from tensormill.llm.quality import labelled_sample, newton_line
from tensormill.llm.recurrent import Adam, gru, gru_back, sigmoid

#: Labelled rows of each kind used for training at most, in the order of a hash of their ids.
TRAIN_ROWS = 1_000
#: Rows whose crc32(id as text) modulo FOLDS is 0 are never used for training.
FOLDS = 5
WINDOW, STRIDE = 32, 16
WORD_DIM, CHAR_DIM, HIDDEN, GRAMS = 8, 8, 8, 1 << 14
#: Bytes of a hashed character n-gram, with signs for the edges of a word.
LENGTHS = (3, 5)
#: A word has an embedding of its own if LEAST training texts hold it, and either this share of them or so many standard
#: deviations more toxic ones than chance would give.
LEAST, MIN_SHARE, EVIDENCE = 4, 0.01, 3.0
#: Words in a worker's table; pieces are short, so this bounds its bytes (about 200 each).
TABLE_WORDS = 100_000
PRIOR = 0.01
#: Epochs after which labels are doubted, and what embeddings lose at each step.
DOUBT_AFTER, DECAY = 4, 0.004
WORD = re.compile(r"[^\W_]+")
#: A longer run of letters and digits, as in scripts without blanks, is read in pieces of so many characters that overlap by so many.
PIECE, LAP = 24, 8


def words_of(text: str) -> list[str]:
    out = []
    for word in WORD.findall(text.lower()):
        if len(word) <= PIECE:
            out.append(word)
        else:
            out += [word[i : i + PIECE] for i in range(0, len(word) - LAP, PIECE - LAP)]
    return out


def grams_of(word: str) -> list[int]:
    edged = ("<" + word + ">").encode()
    return [zlib.crc32(edged[i : i + n]) % GRAMS for n in LENGTHS for i in range(max(1, len(edged) - n + 1))]


def window_starts(n: int) -> list[int]:
    """Starts of overlapping windows that cover n words."""
    if n <= WINDOW:
        return [0]
    out = list(range(0, n - WINDOW, STRIDE))
    return [*out, n - WINDOW]


def sums(place: np.ndarray, values: np.ndarray, n: int) -> np.ndarray:
    """Sums of rows by place."""
    return np.stack([np.bincount(place, values[:, d], n) for d in range(values.shape[1])], 1).astype(np.float32)


class ToxicNet:
    """Weights, and the forward and backward pass over windows of word vectors."""

    def __init__(self, vocabulary: list[str], seed: int = 7):
        rng = np.random.default_rng(seed)
        small = lambda *shape: (rng.standard_normal(shape) * (0.5 / np.sqrt(shape[0]))).astype(np.float32)
        d = WORD_DIM + CHAR_DIM
        self.numbers = {w: i + 1 for i, w in enumerate(vocabulary)}
        self.p = {
            "words": (rng.standard_normal((len(vocabulary) + 1, WORD_DIM)) * 0.1).astype(np.float32),
            "chars": (rng.standard_normal((GRAMS, CHAR_DIM)) * 0.1).astype(np.float32),
            "wf": small(d, 3 * HIDDEN), "wb": small(d, 3 * HIDDEN), "bf": np.zeros(3 * HIDDEN, np.float32), "bb": np.zeros(3 * HIDDEN, np.float32),
            "uf": small(HIDDEN, 3 * HIDDEN), "ub": small(HIDDEN, 3 * HIDDEN),
            "att": small(2 * HIDDEN, 8), "query": small(8), "out": small(2 * HIDDEN), "bias": np.full(1, -1.0, np.float32),
        }
        self.p["words"][0] = 0
        self.slope, self.offset = 1.0, 0.0

    def vector(self, word: str) -> np.ndarray:
        grams = grams_of(word)
        return np.concatenate([self.p["words"][self.numbers.get(word, 0)], self.p["chars"][grams].mean(0)])

    def scores(self, xf: np.ndarray, xb: np.ndarray, mask: np.ndarray | None) -> np.ndarray:
        """Logits of windows; xf and xb are the projected inputs (steps, batch, gates) in reading order."""
        return self.forward(xf, xb, mask, False)[0]

    def forward(self, xf: np.ndarray, xb: np.ndarray, mask: np.ndarray | None, keep: bool):
        p = self.p
        hf, cf = gru(xf, p["uf"], mask, keep)
        hb, cb = gru(xb[::-1], p["ub"], None if mask is None else mask[::-1], keep)
        h = np.concatenate([hf, hb[::-1]], 2)
        a = np.tanh(h @ p["att"])
        e = a @ p["query"]
        if mask is not None:
            e = np.where(mask, e, -30.0)
        w = np.exp(e - e.max(0))
        w /= w.sum(0)
        pooled = np.einsum("tb,tbh->bh", w, h)
        return pooled @ p["out"] + p["bias"][0], (cf, cb, h, a, w, pooled)

    def learn(self, words: np.ndarray, grams: np.ndarray, gram_of: np.ndarray, x: np.ndarray, place: np.ndarray, mask: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[dict, np.ndarray]:
        """Gradients for windows whose words are x[place]; ``words`` are vocabulary numbers of x's rows, ``grams`` the n-grams of row ``gram_of``."""
        p = self.p
        z = x[place]  # (steps, batch, dim)
        logit, (cf, cb, h, a, w, pooled) = self.forward(z @ p["wf"] + p["bf"], z @ p["wb"] + p["bb"], mask, True)
        dlogit = ((sigmoid(logit) - y) * weight).astype(np.float32)
        g = {"out": pooled.T @ dlogit, "bias": dlogit.sum(keepdims=True)}
        dpool = dlogit[:, None] * p["out"]
        dw = np.einsum("bh,tbh->tb", dpool, h)
        de = w * (dw - (w * dw).sum(0))
        da = de[:, :, None] * p["query"] * (1 - a * a)
        g["query"] = np.einsum("tb,tbk->k", de, a)
        g["att"] = np.einsum("tbh,tbk->hk", h, da)
        dh = w[:, :, None] * dpool + da @ p["att"].T
        dxf, g["uf"] = gru_back(np.ascontiguousarray(dh[:, :, :HIDDEN]), p["uf"], mask, cf)
        dxb, g["ub"] = gru_back(np.ascontiguousarray(dh[::-1, :, HIDDEN:]), p["ub"], mask[::-1], cb)
        dxb = dxb[::-1]
        flat = z.reshape(-1, z.shape[2])
        for k, dx in (("f", dxf), ("b", dxb)):
            g["w" + k], g["b" + k] = flat.T @ dx.reshape(len(flat), -1), dx.sum((0, 1))
        dz = dxf @ p["wf"].T + dxb @ p["wb"].T
        per_word = sums(place.ravel(), dz.reshape(len(flat), -1), len(x))
        g["words"] = sums(words, per_word[:, :WORD_DIM], len(p["words"]))
        g["words"][0] = 0
        count = np.bincount(gram_of, minlength=len(x))
        g["chars"] = sums(grams, (per_word[:, WORD_DIM:] / np.maximum(count, 1)[:, None])[gram_of], GRAMS)
        return g, logit


def fit_toxicity(rows: list[tuple[str | None, int]], epochs: int = 7, batch: int = 128, seed: int = 7) -> ToxicNet | None:
    bags = [(words_of(t), y) for t, y in rows if t and y in (0, 1)]
    bags = [(w, y) for w, y in bags if w]
    if len({y for _, y in bags}) < 2:
        return None
    seen, bad = Counter(), Counter()
    for w, y in bags:
        own = set(w)
        seen.update(own)
        if y:
            bad.update(own)
    n_bad = sum(y for _, y in bags)
    share = n_bad / len(bags)
    telling = lambda w, n: bad[w] - n * share >= EVIDENCE * np.sqrt(n * share * (1 - share))
    vocabulary = sorted(w for w, n in seen.items() if n >= LEAST and (n >= MIN_SHARE * len(bags) or telling(w, n)))
    net = ToxicNet(vocabulary, seed)
    names = sorted(seen)
    number = {w: i + 1 for i, w in enumerate(names)}  # 0 is padding
    vocab = np.array([0, *(net.numbers.get(w, 0) for w in names)])
    grams = [[], *(grams_of(w) for w in names)]
    flat, owner = np.array([g for x in grams for g in x]), np.repeat(np.arange(len(grams)), [len(x) for x in grams])
    size = np.maximum(np.bincount(owner, minlength=len(grams)), 1)[:, None]

    # the first coordinate of an embedding starts as the log odds of its word or n-gram
    n_good = len(bags) - n_bad
    log_odds = lambda pos, neg: np.clip(np.log((pos + 0.5) / (n_bad + 1)) - np.log((neg + 0.5) / (n_good + 1)), -3, 3)
    with_gram, bad_gram = np.zeros(GRAMS), np.zeros(GRAMS)
    for w, label in bags:
        own = np.unique(np.concatenate([grams[number[x]] for x in set(w)]).astype(np.int64))
        with_gram[own] += 1
        bad_gram[own] += label
    odds = log_odds(bad_gram, with_gram - bad_gram)
    net.p["chars"][:, 0] = odds * np.minimum(1, with_gram / 8) * 0.5
    if len(vocabulary):
        in_bad, in_all = (np.array([c[w] for w in vocabulary], float) for c in (bad, seen))
        net.p["words"][1:, 0] = log_odds(in_bad, in_all - in_bad) * 0.5

    def inputs() -> np.ndarray:
        mean = sums(owner, net.p["chars"][flat], len(grams)) / size
        return np.concatenate([net.p["words"][vocab], mean], 1)

    windows, bag_of = [], []
    for i, (w, _) in enumerate(bags):
        ids = np.array([number[x] for x in w])
        for s in window_starts(len(ids)):
            part = np.zeros(WINDOW, np.int64)
            cut = ids[s : s + WINDOW]
            part[: len(cut)] = cut
            windows.append(part)
            bag_of.append(i)
    windows, bag_of = np.array(windows), np.array(bag_of)
    y = np.array([y for _, y in bags], np.float32)
    held = np.arange(len(bags)) % 4 == 3  # for the calibration
    rng = np.random.default_rng(seed)
    adam = Adam(net.p, 0.01)
    start = inputs()
    score = (start[:, 0] + start[:, WORD_DIM])[windows].max(1)
    for epoch in range(epochs):
        if epoch:
            score = all_scores(net, inputs(), windows)
        best = np.lexsort((-score, bag_of))
        first = best[np.r_[True, bag_of[best][1:] != bag_of[best][:-1]]]
        if epoch >= DOUBT_AFTER:  # a label that no window of its text supports is taken for an error
            first = first[(y[bag_of[first]] == 0) | (score[first] > -2)]
        first = first[~held[bag_of[first]]]
        second = best[np.r_[False, bag_of[best][1:] == bag_of[best][:-1]]]
        calm = rng.permutation(second[(y[bag_of[second]] == 0) & ~held[bag_of[second]]])[: 2 * len(first)]
        use = rng.permutation(np.concatenate([first, calm]))
        for s in range(0, len(use), batch):
            at = use[s : s + batch]
            place = windows[at].T
            rows_used, local = np.unique(place, return_inverse=True)
            local = local.reshape(place.shape)
            inner = np.isin(owner, rows_used)
            x = inputs_of(net, rows_used, vocab, flat[inner], np.searchsorted(rows_used, owner[inner]))
            t = y[bag_of[at]]
            weight = np.where(t > 0, 0.5 / max(share, 0.05), 0.5 / max(1 - share, 0.05)).astype(np.float32) / len(at)
            g, _ = net.learn(vocab[rows_used], flat[inner], np.searchsorted(rows_used, owner[inner]), x, local, place > 0, t, weight)
            adam.step(g)
            for k in ("words", "chars"):
                net.p[k] *= 1 - DECAY
    top = np.full(len(bags), -np.inf)
    np.maximum.at(top, bag_of, all_scores(net, inputs(), windows))
    use = held & ~((y > 0) & (top < -3))
    if len(set(y[use])) == 2:
        net.slope, net.offset = newton_line(top[use], y[use])
    return net


def inputs_of(net: ToxicNet, rows: np.ndarray, vocab: np.ndarray, grams: np.ndarray, gram_of: np.ndarray) -> np.ndarray:
    mean = sums(gram_of, net.p["chars"][grams], len(rows))
    return np.concatenate([net.p["words"][vocab[rows]], mean / np.maximum(np.bincount(gram_of, minlength=len(rows)), 1)[:, None]], 1)


def all_scores(net: ToxicNet, x: np.ndarray, windows: np.ndarray) -> np.ndarray:
    p, out = net.p, []
    xf, xb = x @ p["wf"] + p["bf"], x @ p["wb"] + p["bb"]
    for s in range(0, len(windows), 4096):
        place = np.ascontiguousarray(windows[s : s + 4096].T)
        mask = place > 0
        out.append(net.scores(xf[place], xb[place], None if mask.all() else mask))
    return np.concatenate(out) if out else np.zeros(0)


class Scorer:
    """Scores texts; a worker's table holds the vectors of words already met."""

    def __init__(self, net: ToxicNet | None):
        self.net, self.numbers = net, {}
        self.vectors = np.zeros((1, WORD_DIM + CHAR_DIM), np.float32)

    def add(self, words: list[str]) -> None:
        net = self.net
        grams = [grams_of(w) for w in words]
        flat, owner = np.array([g for x in grams for g in x]), np.repeat(np.arange(len(words)), [len(x) for x in grams])
        vocab = np.array([net.numbers.get(w, 0) for w in words])
        at = len(self.vectors)
        self.numbers.update(zip(words, range(at, at + len(words)), strict=True))
        mean = sums(owner, net.p["chars"][flat], len(words)) / np.bincount(owner, minlength=len(words))[:, None].astype(np.float32)
        self.vectors = np.concatenate([self.vectors, np.concatenate([net.p["words"][vocab], mean], 1)])

    def __call__(self, texts: list[str]) -> list[float]:
        if self.net is None:
            return [0.0] * len(texts)
        if len(self.numbers) > TABLE_WORDS:
            self.numbers, self.vectors = {}, self.vectors[:1]
        found = [words_of(t) for t in texts]
        if new := [w for w in set().union(*found) if w not in self.numbers]:
            self.add(new)
        get = self.numbers.__getitem__
        places, bag_of = [], []
        for i, w in enumerate(found):
            if not w:
                continue
            ids = np.fromiter(map(get, w), np.int64, len(w))
            starts = np.array(window_starts(len(ids)))
            if len(ids) < WINDOW:
                ids = np.concatenate([ids, np.zeros(WINDOW - len(ids), np.int64)])
            places.append(ids[starts[:, None] + np.arange(WINDOW)])
            bag_of += [i] * len(starts)
        best = np.full(len(texts), np.log(PRIOR / (1 - PRIOR)))
        if places:
            windows = np.concatenate(places)
            used, local = np.unique(windows, return_inverse=True)
            # row 0 of x must be the padding
            x = self.vectors[np.concatenate([[0], used])]
            local = np.where(windows == 0, 0, local.reshape(windows.shape) + 1)
            best_of = np.full(len(texts), -np.inf)
            np.maximum.at(best_of, bag_of, all_scores(self.net, x, local))
            best = np.where(np.isfinite(best_of), self.net.slope * best_of + self.net.offset, best)
        return sigmoid(best.astype(np.float64)).tolist()


def toxicity_scores(spark: SparkSession, docs: DataFrame, labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, held_out, score, predicted) of every row; training sees only rows that are not held out."""
    fold = F.crc32(F.col(id_col).cast("string").cast("binary")) % FOLDS
    net = fit_toxicity(labelled_sample(docs, labels, "toxic", TRAIN_ROWS, where=fold != 0, id_col=id_col))
    shared = spark.sparkContext.broadcast(net)

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for batch in batches:
            for part in slices(batch, 2, 2 << 20):
                score = scorer([t or "" for t in part.column(2).to_pylist()])
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(score, pa.float64()), pa.array([int(s >= 0.5) for s in score], pa.int32())], ["id", "held_out", "score", "predicted"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.coalesce(fold == 0, F.lit(False)).alias("held_out"), F.col("text").alias("__text")).mapInArrow(run, f"id {kind}, held_out boolean, score double, predicted int").withColumnRenamed("id", id_col)
