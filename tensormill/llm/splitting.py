"""The split of text before byte-level merges, compiled into a deterministic transducer.

The pattern (contractions, letter runs, number runs, other runs with one leading blank, white space that
leaves its last blank to what follows) becomes 13 states over 12 character classes. A transition says whether a
token starts at the character read, or at the one before it. A long array of characters is cut into chunks; the
map (state before -> state after) of every chunk is found for all chunks at once, the maps are composed by a
parallel prefix scan, and a second pass with the then known states writes the boundaries.
"""

from __future__ import annotations

import functools
import sys
import unicodedata

import numpy as np

# fixed values: characters with the Unicode property White_Space
SPACES = [*range(9, 14), 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]

CLASSES = ("finisher", "r", "v", "l", "e", "letter", "number", "blank", "white", "quote", "other", "end", "pad")
FINISHER, R, V, L_, E, LETTER, NUMBER, BLANK, WHITE, QUOTE, OTHER, END, PAD = range(13)
STATES = ("start", "letters", "numbers", "others", "quote", "quote_r", "quote_v", "quote_l", "contraction", "one_blank", "run_blank", "one_white", "run_white")
START, LETTERS, NUMBERS, OTHERS, Q, QR, QV, QL, DONE, ONE_BLANK, RUN_BLANK, ONE_WHITE, RUN_WHITE = range(13)
HERE, BEFORE = 1, 2
WIDTH = 16
CHUNK = 128


@functools.cache
def class_table() -> np.ndarray:
    out = np.full(sys.maxunicode + 2, OTHER, np.uint8)
    for c in range(sys.maxunicode + 1):
        kind = unicodedata.category(chr(c))[0]
        if kind == "L":
            out[c] = LETTER
        elif kind == "N":
            out[c] = NUMBER
    out[SPACES] = WHITE
    for chars, kind in (("stmd", FINISHER), ("r", R), ("v", V), ("l", L_), ("e", E), (" ", BLANK), ("'", QUOTE)):
        for c in chars:
            out[ord(c)] = kind
    out[-1] = END
    return out


#: The code point that stands between two texts.
SEPARATOR = sys.maxunicode + 1


def fresh(kind: int) -> int:
    """The state after the first character of a token."""
    if kind <= LETTER:
        return LETTERS
    return {NUMBER: NUMBERS, BLANK: ONE_BLANK, WHITE: ONE_WHITE, QUOTE: Q, OTHER: OTHERS, END: START}[kind]


def step(state: int, kind: int) -> tuple[int, int]:
    """The next state and where tokens start."""
    letter, white = kind <= LETTER, kind in (BLANK, WHITE)
    if kind == PAD:
        return state, 0
    if state == LETTERS and letter or state == NUMBERS and kind == NUMBER or state == OTHERS and kind in (QUOTE, OTHER):
        return state, 0
    if state == Q:
        if kind in (QUOTE, OTHER):
            return OTHERS, 0
        if kind in (FINISHER, R, V, L_):
            return {FINISHER: DONE, R: QR, V: QV, L_: QL}[kind], 0
    if state in (QR, QV, QL):
        if kind == (L_ if state == QL else E):
            return DONE, 0
        after, out = step(LETTERS, kind)
        return after, out | BEFORE
    if state in (ONE_BLANK, RUN_BLANK, ONE_WHITE, RUN_WHITE):
        if white:
            return RUN_BLANK if kind == BLANK else RUN_WHITE, 0
        if kind != END and state in (ONE_BLANK, RUN_BLANK):
            return OTHERS if kind == QUOTE else fresh(kind), BEFORE if state == RUN_BLANK else 0
        if kind != END and state == RUN_WHITE:
            return fresh(kind), BEFORE | HERE
    return fresh(kind), HERE


@functools.cache
def machine() -> tuple[np.ndarray, np.ndarray]:
    """Next states (times WIDTH) and outputs, by state * WIDTH + class."""
    after, out = np.zeros(256, np.uint8), np.zeros(256, np.uint8)
    for s in range(len(STATES)):
        for k in range(len(CLASSES)):
            n, o = step(s, k)
            after[s * WIDTH + k], out[s * WIDTH + k] = n * WIDTH, o
    return after, out


def starts(kinds: np.ndarray) -> np.ndarray:
    """For an array of classes that begins at the start of a text: whether a token (or END) starts at each place."""
    after, out = machine()
    n = len(kinds)
    if not n:
        return np.zeros(0, bool)
    chunks = -(-n // CHUNK)
    grid = np.full(chunks * CHUNK, PAD, np.uint8)
    grid[:n] = kinds
    grid = np.ascontiguousarray(grid.reshape(chunks, CHUNK).T)
    maps = np.repeat((np.arange(len(STATES), dtype=np.uint8) * WIDTH)[:, None], chunks, 1)
    for row in grid:
        maps = after[maps + row]
    maps //= WIDTH
    jump = 1
    while jump < chunks:  # prefix scan: map c becomes the composition of maps 0..c
        later = maps.copy()
        later[:, jump:] = np.take_along_axis(maps[:, jump:], maps[:, :-jump].astype(np.intp), 0)
        maps, jump = later, 2 * jump
    state = np.zeros(chunks, np.uint8)
    state[1:] = maps[START, :-1] * WIDTH
    bits = np.empty((CHUNK, chunks), np.uint8)
    for j, row in enumerate(grid):
        at = state + row
        bits[j] = out[at]
        state = after[at]
    bits = bits.T.ravel()[:n]
    found = bits & HERE != 0
    found[:-1] |= bits[1:] & BEFORE != 0
    return found


def pieces(texts: list[str]) -> list[list[str]]:
    """The pre-tokens of each text."""
    joined = "".join(texts)
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    points = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
    ends = np.cumsum(lengths)
    # one END after each text
    kinds = np.insert(class_table()[points], ends, END) if len(texts) else np.zeros(0, np.uint8)
    found = np.flatnonzero(starts(kinds) & (kinds != END)) if len(kinds) else np.zeros(0, np.int64)
    closes = ends + np.arange(len(texts))
    cuts = np.searchsorted(found, closes)
    # back to offsets in the joined text
    places = found - np.searchsorted(closes, found)
    out, lo = [], 0
    for text, hi, end in zip(texts, cuts.tolist(), ends.tolist(), strict=True):
        base = end - len(text)
        at = (places[lo:hi] - base).tolist()
        at.append(len(text))
        out.append([text[a:b] for a, b in zip(at, at[1:])])  # noqa: B905
        lo = hi
    return out
