"""Personal data by patterns and a character-level bidirectional LSTM with CRF transitions (operator 7).

Patterns give the base spans of four kinds. A tagger adds spans that the patterns miss: secrets behind a name (``token = "..."``), and base kinds in
other notations (``name (at) host (dot) org``, ``10[.]0[.]0[.]7``, a telephone number without plus, a card number with points). Characters are embedded
by class, two LSTM layers read a window in both directions, a linear chain CRF scores tags (outside, first and further character of each kind). It
is trained in numpy on labelled spans: windows of a bounded sample of documents with their base spans, and the same with spans of documented templates
(``TEMPLATES``) put between their words, besides numbers, dates and versions that are no personal data. Texts are cut into overlapping windows; in
each the best tag path is found, a span counts in the window in whose middle it lies, and all are reconciled: base spans stay; a further span
needs a mean posterior of ``CERTAIN``, is stretched to the ends of its run of characters, has to pass the check of its kind, and may not
overlap a base span or a candidate of the patterns that failed its check. All spans that the templates can make hold a digit, an at sign, a
written "dot" or "at" in brackets, or follow a quote: a window without any of these (``NEEDED``) is not run.

Defined results: null text is empty; offsets are code points; equal rows get equal results; without sample documents the tagger adds none; an empty
table gives an empty result; further columns of the input are ignored. Of overlapping added spans the longest stays, of equally long ones the
first. A very long text is read to its end in time in proportion to its length.
"""

from __future__ import annotations

import bisect
import random
import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import lean, slices
from tensormill.llm.quality import TRAIN_CHARS
from tensormill.llm.recurrent import Adam, lstm, lstm_back

KINDS = ("email", "ip", "card", "phone")
# fixed values: the base patterns
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
#: Kinds of the tagger: the base ones and secrets.
TAGGED = (*KINDS, "secret")
#: Numbers with points between: a run holds whole IP candidates, none reaches beyond it.
DOTTED = re.compile(r"[0-9]++(?:\.[0-9]++)*+")
#: Documents the tagger is trained on at most, in the order of a hash of their ids.
TRAIN_DOCS = 400
#: Steps of training at least, for small samples.
LEAST_STEPS = 240
#: Windows it is trained on at most, drawn at random.
TRAIN_WINDOWS = 4_096
WINDOW, STRIDE = 96, 48
EMBED, HIDDEN = 10, 16
CERTAIN = 0.9
MASKS = {"email": "[EMAIL]", "ip": "[IP]", "card": "[CARD]", "phone": "[PHONE]", "secret": "[SECRET]"}
NEEDED = re.compile(r"""[0-9@]|[=:]\s?["']|[\[({]\s?(?:at|dot)\s?[\])}]|\bdot\b""", re.IGNORECASE)

Span = tuple[str, int, int]


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def emails(text: str) -> Iterator[re.Match]:
    """Matches from the left; only runs of characters around an at sign are searched."""
    at, low = text.find("@"), 0
    while at >= 0:
        start = at
        while start > low and text[start - 1] in LOCAL:
            start -= 1
        m = EMAIL.match(text, start) if start < at else None
        if m:
            yield m
            low = m.end()
        at = text.find("@", max(at + 1, low))


LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def addresses(text: str) -> Iterator[tuple[int, int]]:
    """Matches of ``IP`` from the left: four numbers after four of each run."""
    for run in DOTTED.finditer(text):
        parts = run[0].split(".")
        at = run.start()
        for k in range(0, len(parts) - 3, 4):
            size = sum(map(len, parts[k : k + 4])) + 3
            yield at, at + size
            at += size + 1


def ip_valid(text: str) -> bool:
    return all(len(p.lstrip("0")) < 4 and int(p) < 256 for p in text.split("."))


def digits_of(text: str) -> str:
    return re.sub("[^0-9]", "", text)


def base_spans(text: str) -> tuple[list[Span], list[tuple[int, int]]]:
    """The base spans in the order of start and kind, and the extents of candidates that fail their check, in the order of their starts."""
    found, failed = [], []
    if "@" in text:
        found += [("email", *m.span()) for m in emails(text)]
    if "." in text:
        for a, b in addresses(text):
            if ip_valid(text[a:b]):
                found.append(("ip", a, b))
            else:
                failed.append((a, b))
    for kind, pattern, needed, least, most in (("card", CARD, "", 14, 19), ("phone", PHONE, "+", 10, 15)):
        if needed in text:
            for m in pattern.finditer(text):
                digits = digits_of(m[0])
                if least <= len(digits) <= most and (kind == "phone" or luhn(digits)):
                    found.append((kind, *m.span()))
                elif kind == "phone" or len(m[0]) >= 14:
                    failed.append(m.span())
    return sorted(found, key=lambda s: (s[1], KINDS.index(s[0]))), sorted(failed)


def digest(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (s[1], TAGGED.index(s[0]), s[2])))


def word_of(rng: random.Random, low: int, high: int) -> str:
    return "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(low, high)))


def drawn(rng: random.Random, chars: str, sizes: tuple[int, ...]) -> str:
    return "".join(rng.choices(chars, k=rng.choice(sizes)))


def secret_text(rng: random.Random) -> tuple[str, str, str]:
    name = rng.choice(["token", "secret", "key", "api_key", "apikey", "access_key", "password", "passwd", "auth_token", "client_secret"])
    value = drawn(rng, *rng.choice([("0123456789abcdef", (32, 40, 40, 64)), ("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", (20, 24, 32, 40)), ("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", (28, 40, 44))]))
    if rng.random() < 0.3:
        name, value = name.upper(), value.upper()
    quote = rng.choice(['"', '"', "'", ""])
    return name + rng.choice([" = ", "=", ": ", ":"]) + quote, value, quote


def email_text(rng: random.Random) -> tuple[str, str, str]:
    at, dot = rng.choice([(" (at) ", " (dot) "), (" [at] ", " [dot] "), ("(at)", "."), ("[at]", "."), (" at ", " dot "), (" @ ", " . ")])
    return "", word_of(rng, 3, 9) + rng.choice(["", dot + word_of(rng, 3, 8), str(rng.randint(1, 99))]) + at + word_of(rng, 3, 9) + dot + rng.choice(["com", "org", "net", "de", "fr", "example"]), ""


def ip_text(rng: random.Random) -> tuple[str, str, str]:
    return "", rng.choice(["[.]", " . ", "(.)", " dot "]).join(str(rng.randint(0, 255)) for _ in range(4)), ""


def phone_text(rng: random.Random) -> tuple[str, str, str]:
    a, b, c = rng.randint(200, 999), rng.randint(200, 999), rng.randint(0, 9999)
    return "", rng.choice(["({}) {}-{:04}", "{}-{}-{:04}", "{}.{}.{:04}", "001 {} {} {:04}"]).format(a, b, c), ""


def card_text(rng: random.Random) -> tuple[str, str, str]:
    digits = "".join(rng.choices("0123456789", k=15))
    digits += next(d for d in "0123456789" if luhn(digits + d))
    return "", rng.choice([".", "/", "_"]).join(digits[i : i + 4] for i in range(0, 16, 4)), ""


def harmless_text(rng: random.Random) -> tuple[str, str, str]:
    n = rng.randint(0, 9999)
    return rng.choice([f"version {n % 10}.{n % 7}.{n % 13}", f"20{n % 100:02}-0{1 + n % 9}-{10 + n % 19}", f"{n % 24}:{10 + n % 50}", f"{n}.{n % 100:02}", f"No. {n * 9973}", f"chapter {n % 40}", f"name = {word_of(rng, 3, 9)}", f'title: "{word_of(rng, 4, 12)}"', f"{n * 7919 * 10**8 + 12345678}", f"({n % 12}) {word_of(rng, 3, 8)} dot {word_of(rng, 3, 8)}", "at " + word_of(rng, 4, 9)]), "", ""


#: What is put between the words of sample texts: (text before, span, text after) of a kind; None for what is no personal data.
TEMPLATES: list[tuple[str | None, Callable[[random.Random], tuple[str, str, str]]]] = [("secret", secret_text), ("secret", secret_text), ("email", email_text), ("ip", ip_text), ("phone", phone_text), ("card", card_text), (None, harmless_text), (None, harmless_text)]


def with_templates(text: str, spans: list[Span], rng: random.Random) -> tuple[str, list[Span]]:
    """A text with a template's span between its words about every ``STRIDE`` characters, outside of its own spans."""
    out, moved, at, size = [], [], 0, 0
    ends = [(a, b) for _, a, b in spans]
    own = list(spans)
    for m in re.finditer(r" ", text):
        p = m.start() + 1
        if p - at < rng.randint(STRIDE, 2 * WINDOW) or any(a < p < b for a, b in ends):
            continue
        while own and own[0][2] <= p:
            k, a, b = own.pop(0)
            moved.append((k, a - at + size, b - at + size))
        out.append(text[at:p])
        size += p - at
        at = p
        kind, make = rng.choice(TEMPLATES)
        before, inner, after = make(rng)
        if kind:
            moved.append((kind, size + len(before), size + len(before) + len(inner)))
        piece = before + inner + after + rng.choice([" ", ". ", ", ", "! "])
        out.append(piece)
        size += len(piece)
    moved += [(k, a - at + size, b - at + size) for k, a, b in own]
    return "".join([*out, text[at:]]), sorted(moved, key=lambda s: s[1])


def codes(text: str) -> np.ndarray:
    """ASCII by itself; letters beyond it are one class, all else another."""
    points = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    return np.where(points < 128, points, np.where(points < 0x2000, 128, 129)).astype(np.int64)


TAGS = 1 + 2 * len(TAGGED)
PAD = 130


class Tagger:
    def __init__(self, seed: int = 11):
        rng = np.random.default_rng(seed)
        small = lambda *shape: (rng.standard_normal(shape) / np.sqrt(shape[0])).astype(np.float32)
        self.p = {
            "embed": small(131, EMBED) * 3, "wf": small(EMBED, 4 * HIDDEN), "wb": small(EMBED, 4 * HIDDEN), "uf": small(HIDDEN, 4 * HIDDEN), "ub": small(HIDDEN, 4 * HIDDEN),
            "bf": np.zeros(4 * HIDDEN, np.float32), "bb": np.zeros(4 * HIDDEN, np.float32), "out": small(2 * HIDDEN, TAGS), "bias": np.zeros(TAGS, np.float32), "trans": np.zeros((TAGS, TAGS), np.float32),
        }
        # a further character follows the same kind only
        self.barred = np.zeros((TAGS, TAGS), bool)
        for k in range(len(TAGGED)):
            self.barred[:, 2 + 2 * k] = True
            self.barred[[1 + 2 * k, 2 + 2 * k], 2 + 2 * k] = False

    def emissions(self, ids: np.ndarray, keep: bool = False):
        """ids (steps, batch) -> scores (steps, batch, tags)."""
        p = self.p
        x = p["embed"][ids]
        hf, cf = lstm(x @ p["wf"] + p["bf"], p["uf"], keep)
        hb, cb = lstm((x @ p["wb"] + p["bb"])[::-1], p["ub"], keep)
        h = np.concatenate([hf, hb[::-1]], 2)
        return h @ p["out"] + p["bias"], (x, h, cf, cb)

    def transitions(self) -> np.ndarray:
        return np.where(self.barred, -1e4, self.p["trans"]).astype(np.float32)

    def posteriors(self, e: np.ndarray):
        """Tag posteriors, pair posteriors summed over steps and batch, log partition."""
        t, (steps, batch, n) = self.transitions(), e.shape
        fore, back = np.empty_like(e), np.zeros_like(e)
        first = np.zeros(n, np.float32)
        first[2::2] = -1e4
        fore[0] = e[0] + first
        lse = lambda a, ax: (m := a.max(ax, keepdims=True)).squeeze(ax) + np.log(np.exp(a - m).sum(ax))
        for s in range(1, steps):
            fore[s] = e[s] + lse(fore[s - 1][:, :, None] + t, 1)
        z = lse(fore[-1], 1)
        for s in range(steps - 2, -1, -1):
            back[s] = lse(t + (e[s + 1] + back[s + 1])[:, None, :], 2)
        marginal = np.exp(fore + back - z[None, :, None])
        pairs = np.zeros((n, n))
        for s in range(1, steps):
            pairs += np.exp(np.minimum(fore[s - 1][:, :, None] + t + (e[s] + back[s])[:, None, :] - z[:, None, None], 0)).sum(0)
        return marginal, pairs, z

    def learn(self, ids: np.ndarray, tags: np.ndarray) -> dict[str, np.ndarray]:
        p = self.p
        e, (x, h, cf, cb) = self.emissions(ids, True)
        marginal, pairs, _ = self.posteriors(e)
        steps, batch = ids.shape
        de = marginal.astype(np.float32)
        s, b = np.indices(ids.shape)
        de[s, b, tags] -= 1
        real = np.zeros((TAGS, TAGS))
        np.add.at(real, (tags[:-1].ravel(), tags[1:].ravel()), 1)
        de /= batch
        g = {"trans": np.where(self.barred, 0, (pairs - real) / batch).astype(np.float32), "bias": de.sum((0, 1)), "out": h.reshape(-1, 2 * HIDDEN).T @ de.reshape(-1, TAGS)}
        dh = de @ p["out"].T
        dxf, g["uf"] = lstm_back(np.ascontiguousarray(dh[:, :, :HIDDEN]), p["uf"], cf)
        dxb, g["ub"] = lstm_back(np.ascontiguousarray(dh[::-1, :, HIDDEN:]), p["ub"], cb)
        dxb = dxb[::-1]
        flat = x.reshape(-1, EMBED)
        for k, dx in (("f", dxf), ("b", dxb)):
            g["w" + k], g["b" + k] = flat.T @ dx.reshape(len(flat), -1), dx.sum((0, 1))
        dx = (dxf @ p["wf"].T + dxb @ p["wb"].T).reshape(-1, EMBED)
        g["embed"] = np.stack([np.bincount(ids.ravel(), dx[:, d], 131) for d in range(EMBED)], 1).astype(np.float32)
        return g

    def decode(self, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Best tags (steps, batch) and their posteriors."""
        t, (steps, batch, n) = self.transitions(), e.shape
        score = e[0].copy()
        score[:, 2::2] -= 1e4
        back = np.empty((steps, batch, n), np.int8)
        for s in range(1, steps):
            both = score[:, :, None] + t
            back[s] = both.argmax(1)
            score = both.max(1) + e[s]
        tags = np.empty((steps, batch), np.int64)
        tags[-1] = score.argmax(1)
        rows = np.arange(batch)
        for s in range(steps - 1, 0, -1):
            tags[s - 1] = back[s, rows, tags[s]]
        marginal = self.posteriors(e)[0]
        s, b = np.indices(tags.shape)
        return tags, marginal[s, b, tags]


def cut(ids: np.ndarray, start: int) -> np.ndarray:
    out = np.full(WINDOW, PAD)
    part = ids[start : start + WINDOW]
    out[: len(part)] = part
    return out


def labelled_windows(text: str, spans: list[Span], rng: random.Random) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Windows around what a span needs; overlapping spans are labelled by the one that starts first.

    A run that might be a secret and has no label is neither one nor none: windows that touch it are left out.
    """
    ids, tags, last = codes(text), np.zeros(len(text), np.int64), 0
    for kind, a, b in spans:
        if a >= last:
            tags[a:b] = 2 + 2 * TAGGED.index(kind)
            tags[a] -= 1
            last = b
    unknown = Taken([(a, b) for a, b in zip(*secret_runs(text), strict=True) if not tags[a:b].any() and not text[a:b].isalpha()])
    for c in sorted({m.start() // STRIDE for m in NEEDED.finditer(text)}):
        start = max(0, c * STRIDE - rng.randrange(STRIDE))
        if tags[start] and tags[start] % 2 == 0:
            continue  # begins inside a span
        if unknown.meets(start, start + WINDOW):
            continue
        y = np.zeros(WINDOW, np.int64)
        part = tags[start : start + WINDOW]
        y[: len(part)] = part
        yield cut(ids, start), y


def fit_tagger(texts: list[str | None], epochs: int = 8, batch: int = 64, seed: int = 11) -> Tagger | None:
    """Trains on the texts with their base spans, and on them with spans of the templates."""
    rng = random.Random(seed)
    pairs = []
    for text in texts:
        if not text:
            continue
        spans = base_spans(text)[0]
        pairs += labelled_windows(text, spans, rng)
        pairs += labelled_windows(*with_templates(text, spans, rng), rng)
    if not any(y.any() for _, y in pairs):
        return None
    rng.shuffle(pairs)
    x, y = (np.array(z) for z in zip(*pairs[:TRAIN_WINDOWS], strict=True))
    net = Tagger(seed)
    order_of, adam = np.random.default_rng(seed), Adam(net.p, 0.02)
    turns = max(epochs, -(-LEAST_STEPS * batch // len(x)))
    for turn in range(turns):
        adam.rate = 0.02 * (1 - 0.9 * turn / turns)
        order = order_of.permutation(len(x))
        for s in range(0, len(x), batch):
            at = order[s : s + batch]
            adam.step(net.learn(x[at].T, y[at].T))
    return net


#: A run of characters that a secret may lie in, and how far spans of other kinds may be stretched.
SECRET_RUN = re.compile(r"[A-Za-z0-9+/_-]++=*+")
REACH = 32


def secret_runs(text: str) -> tuple[list[int], list[int]]:
    """Starts and ends of the runs that are long enough for a secret."""
    found = [m.span() for m in SECRET_RUN.finditer(text) if m.end() - m.start() >= 16]
    return [a for a, _ in found], [b for _, b in found]


def settled(kind: str, text: str, a: int, b: int, runs: tuple[list[int], list[int]]) -> Span | None:
    """A span found by the tagger, with the ends of its run of characters, if it passes the check of its kind."""
    if kind == "secret":
        at = bisect.bisect_right(runs[0], (a + b) // 2) - 1
        if at < 0 or runs[1][at] <= (a + b) // 2:
            return None
        a, b = runs[0][at], runs[1][at]
        return (kind, a, b) if re.search("[0-9]", text[a:b]) else None
    low, high = a - REACH, b + REACH
    while a > max(0, low) and text[a - 1].isalnum():
        a -= 1
    while b < min(len(text), high) and text[b].isalnum():
        b += 1
    if a == low or b == high:
        return None
    inner = text[a:b]
    digits = digits_of(inner)
    if kind == "email":
        good = re.search(r"@|\bat\b", inner, re.IGNORECASE) is not None and re.search(r"\.|\bdot\b", inner, re.IGNORECASE) is not None
    elif kind == "ip":
        parts = re.findall("[0-9]+", inner)
        good = len(parts) == 4 and ip_valid(".".join(parts))
    elif kind == "card":
        good = 14 <= len(digits) <= 19 and luhn(digits)
    else:
        good = 10 <= len(digits) <= 15 and len(digits) * 2 > b - a
    return (kind, a, b) if good else None


class Taken:
    """Disjoint extents in order, to ask whether another overlaps one of them."""

    def __init__(self, extents: list[tuple[int, int]]):
        self.starts, self.ends = [], []
        for a, b in sorted(extents):
            if self.ends and a < self.ends[-1]:
                self.ends[-1] = max(self.ends[-1], b)
            else:
                self.starts.append(a)
                self.ends.append(b)

    def meets(self, a: int, b: int) -> bool:
        return bisect.bisect_right(self.ends, a) < bisect.bisect_left(self.starts, b)

    def add(self, a: int, b: int) -> None:
        at = bisect.bisect_left(self.starts, a)
        self.starts.insert(at, a)
        self.ends.insert(at, b)


def added_spans(net: Tagger | None, texts: list[str], known: list[tuple[list[Span], list[tuple[int, int]]]]) -> list[list[Span]]:
    """Spans that the tagger adds to each text."""
    out: list[list[Span]] = [[] for _ in texts]
    if net is None:
        return out
    # windows are decoded as they fill a block, so a long text does not make them all at once
    windows, places = [], []
    runs: dict[int, tuple[list[int], list[int]]] = {}
    taken = [Taken([*((a, b) for _, a, b in base), *failed]) for base, failed in known]
    margin = STRIDE // 2

    def decode() -> None:
        tags, sure = net.decode(net.emissions(np.array(windows).T)[0])
        for (i, s), own, chance in zip(places, tags.T, sure.T, strict=True):
            for t in np.flatnonzero(own % 2 == 1).tolist():
                end = t + 1
                while end < WINDOW and own[end] == own[t] + 1:
                    end += 1
                a, b = s + t, s + end
                middle = (a + b) // 2
                mine = middle >= (s + margin if s else 0) and middle < s + WINDOW - margin
                if not mine or b > len(texts[i]) or end - t < 5 or chance[t:end].mean() < CERTAIN:
                    continue
                kind = TAGGED[int(own[t]) // 2]
                if kind == "secret" and i not in runs:
                    runs[i] = secret_runs(texts[i])
                span = settled(kind, texts[i], a, b, runs.get(i, ([], [])))
                if span and not taken[i].meets(span[1], span[2]):
                    out[i].append(span)
        windows.clear()
        places.clear()

    for i, text in enumerate(texts):
        starts = sorted({s for m in NEEDED.finditer(text) for s in (m.start() // STRIDE * STRIDE, m.start() // STRIDE * STRIDE - STRIDE) if s >= 0})
        if not starts:
            continue
        ids = codes(text)
        for s in starts:
            windows.append(cut(ids, s))
            places.append((i, s))
            if len(windows) == 1024:
                decode()
    if windows:
        decode()
    for i, spans in enumerate(out):
        chosen, held = [], Taken([])
        for span in sorted(set(spans), key=lambda s: (s[1] - s[2], s[1], TAGGED.index(s[0]))):  # the longest first
            if not held.meets(span[1], span[2]):
                chosen.append(span)
                held.add(span[1], span[2])
        out[i] = chosen
    return out


def masked(text: str, spans: list[Span]) -> str:
    """Overlapping spans are masked together by the mark of the first."""
    out, last = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= last:
            out += [text[last:a], MASKS[kind]]
        last = max(last, b)
    return "".join([*out, text[last:]])


def train_tagger(docs: DataFrame, id_col: str = "doc_id") -> Tagger | None:
    """Ids are chosen first, so that no task sends texts that are not taken."""
    digits = docs.select(F.col(id_col).alias("chosen"), "text").filter((F.length("text") <= TRAIN_CHARS) & F.col("text").rlike("[0-9@]"))
    order = [F.xxhash64("chosen"), "chosen"]
    ids = digits.select("chosen").distinct().orderBy(*order).limit(TRAIN_DOCS)
    rows = digits.join(F.broadcast(ids), "chosen").groupBy("chosen").agg(F.min("text").alias("text"))
    return fit_tagger([r.text for r in rows.orderBy(*order).collect()])


def personal_data(spark: SparkSession, docs: DataFrame, carried: list[str], mask: bool = False) -> DataFrame:
    """``carried`` columns with the counts of base spans, and ``base`` and ``spans`` as joined strings; with ``mask`` also ``masked`` text."""
    shared = spark.sparkContext.broadcast(train_tagger(docs))
    counts = [f"n_{k}" for k in KINDS]

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = shared.value
        for batch in batches:
            for part in slices(batch, batch.num_columns - 1):
                texts = [t or "" for t in part.column(part.num_columns - 1).to_pylist()]
                known = [base_spans(t) for t in texts]
                more = added_spans(net, texts, known)
                every = [b + m for (b, _), m in zip(known, more, strict=True)]
                columns = [pa.array([sum(s[0] == k for s in b) for b, _ in known], pa.int64()) for k in KINDS]
                columns += [pa.array([digest(b) for b, _ in known]), pa.array(map(digest, every), pa.string())]
                if mask:
                    columns.append(pa.array(map(masked, texts, every), pa.string()))
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *columns], [*carried, *counts, "base", "spans", *["masked"] * mask])

    kinds = [f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in carried]
    schema = ", ".join([*kinds, *(f"{c} long" for c in counts), "base string, spans string", *["masked string"] * mask])
    return docs.select(*carried, F.col("text").alias("__text")).mapInArrow(run, schema)
