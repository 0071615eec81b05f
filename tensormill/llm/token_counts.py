"""Token counts by finite-state tokenizer compilation (operator 4).

A tokenizer file is compiled into two deterministic transducers.

* The splitter of ``splitting.py`` finds pre-tokens; chunk maps are composed by a prefix scan.
* The merge transducer reads a pre-token byte by byte. Whether a token can follow another depends on these two alone: the pair stays apart if no
  merge of an inner boundary comes before the merges that built both. So the encoding of a prefix is that of a shorter prefix plus one token. A state
  holds what later bytes can still ask for: each place from which a token may be under way, with its node in the tree of tokens, the last token of the
  encoding up to there, and how many tokens that encoding has less than the present one. A transition emits by how much the number of tokens
  changes with its byte. States and transitions are compiled when they are first met and kept in a bounded table.

A long pre-token is cut into chunks whose maps (state before -> state after, emitted count) are composed in pairs, level after level; a map is
known for the states that were asked for, and equal chunks, or equal compositions, are one map. Counts of pre-tokens that recur are kept in a table.

Defined results: null or empty text has 0 bytes and 0 tokens. Rows that repeat are counted each by itself, in a
table without rows the result has none, further columns of the input are ignored. There are no ties. A very long text or pre-token takes time in
proportion to its length; a task holds about ten times its bytes.
"""

from __future__ import annotations

import functools
import json
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tensormill.llm.common import Recent, lean, slices
from tensormill.llm.splitting import pieces

#: Bytes of a worker's table of pre-tokens; compiled states (about 500 bytes each); remembered pairs of tokens.
TABLE_BYTES, STATES, PAIRS = 48 << 20, 150_000, 200_000
#: Bytes of a chunk of a long pre-token.
CHUNK = 1024

#: (node, last token, tokens less than at present) of each place from which a token may be under way, one after the other.
State = tuple[int, ...]


@functools.cache
def byte_letters() -> dict[str, int]:
    """The printable letter that stands for each byte in a vocabulary file, inverted."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class ChunkMap:
    """state -> (state after a stretch of bytes, emitted count), for those states that were asked for."""

    def __init__(self, read):
        self.read, self.known = read, {}

    def __call__(self, state: State) -> tuple[State, int]:
        out = self.known.get(state)
        if out is None:
            out = self.known[state] = self.read(state)
        return out


def composed(first: ChunkMap, second: ChunkMap) -> ChunkMap:
    def read(state: State) -> tuple[State, int]:
        middle, n = first(state)
        end, more = second(middle)
        return end, n + more

    return ChunkMap(read)


class MergeTransducer:
    """Counts tokens of pre-tokens. Tokens are numbered in the order of their merges."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.special = [t["content"] for t in spec["added_tokens"] if t["special"]]
        letters = byte_letters()
        read = lambda s: bytes(letters[c] for c in s)
        self.number: dict[bytes, int] = {bytes([b]): b for b in range(256)}
        self.pair: dict[tuple[int, int], int] = {}
        self.halves: list[tuple[int, int]] = [(b, b) for b in range(256)]
        for merge in spec["model"]["merges"]:
            left, right = map(read, merge.split(" ") if isinstance(merge, str) else merge)
            a, b = self.number[left], self.number[right]
            made = self.number.setdefault(left + right, len(self.halves))
            if made == len(self.halves):
                self.halves.append((a, b))
            self.pair.setdefault((a, b), made)
        self.whole: dict[int, bool] = {}
        #: token and token -> whether the second may follow the first
        self.follows: dict[int, bool] = {}
        #: Tokens that can be emitted at all.
        self.emitted = {t: i for t, i in self.number.items() if self.stands(i)}
        # the tree of emitted tokens: children by node and byte; the token that ends at a node; nodes that go on
        self.child: dict[int, int] = {}
        self.token_at: dict[int, int] = {}
        self.inner: set[int] = set()
        nodes = 1
        for data, token in self.emitted.items():
            node = 0
            for byte in data:
                self.inner.add(node)
                key = node << 8 | byte
                node = self.child.get(key, 0)
                if not node:
                    node = self.child[key] = nodes
                    nodes += 1
            self.token_at[node] = token
        self.moves: dict[State, dict[int, tuple[State, int]]] = {}
        self.known = Recent(lambda piece: self.run(piece.encode()), TABLE_BYTES)

    def apart(self, left: int, right: int) -> bool:
        """Whether the encoding of the two tokens' bytes is these two tokens."""
        pair, halves, bound = self.pair, self.halves, 1 << 60
        while True:
            if pair.get((left, right), bound) < bound:
                return False
            if left > right:  # the later merge is undone first
                bound, left = left, halves[left][1]
                if left != bound:
                    continue
                bound, right = right + 1, halves[right][0]
                if right + 1 == bound:
                    return True
            else:
                bound, right = right + 1, halves[right][0]
                if right + 1 != bound:
                    continue
                bound, left = left, halves[left][1]
                if left == bound:
                    return True

    def stands(self, token: int) -> bool:
        """Whether a token's bytes are encoded as that token: so if its halves stand and only their own merge joins them."""
        known = self.whole.get(token)
        if known is None:
            a, b = self.halves[token]
            if token < 256:
                known = True
            else:
                known = self.stands(a) and self.stands(b) and self.joins(a, b, token)
            self.whole[token] = known
        return known

    def joins(self, left: int, right: int, token: int) -> bool:
        del self.pair[left, right]
        try:
            return self.apart(left, right)
        finally:
            self.pair[left, right] = token

    def may_follow(self, last: int, token: int) -> bool:
        key = last << 20 | token
        ok = self.follows.get(key)
        if ok is None:
            if len(self.follows) > PAIRS:
                self.follows.clear()
            ok = self.follows[key] = self.apart(last, token)
        return ok

    def compiled(self, state: State, byte: int) -> tuple[State, int]:
        """The transition of a state with a byte: the next state and the change of the number of tokens."""
        alive, new, count = [], -1, 0
        child, token_at, inner = self.child.get, self.token_at.get, self.inner
        for p in range(0, len(state), 3):
            node = child(state[p] << 8 | byte)
            if node is None:
                continue
            last, less = state[p + 1], state[p + 2]
            if new < 0 and (token := token_at(node)) is not None and (last < 0 or self.may_follow(last, token)):
                new, count = token, 1 - less
            if node in inner:
                alive += (node, last, less)
        for p in range(2, len(alive), 3):
            alive[p] += count
        return (*alive, 0, new, 0), count

    def read(self, data: bytes, state: State) -> tuple[State, int]:
        moves, total = self.moves, 0
        for byte in data:
            row = moves.get(state)
            if row is None:
                if len(moves) > STATES:
                    moves.clear()
                row = moves[state] = {}
            step = row.get(byte)
            if step is None:
                step = row[byte] = self.compiled(state, byte)
            state, total = step[0], total + step[1]
        return state, total

    def run(self, data: bytes) -> int:
        """The number of tokens of one pre-token."""
        if data in self.emitted:
            return 1
        start = (0, -1, 0)
        if len(data) <= CHUNK:
            return self.read(data, start)[1]
        leaves: dict[bytes, ChunkMap] = {}
        level = []
        for at in range(0, len(data), CHUNK):
            part = data[at : at + CHUNK]
            if part not in leaves:
                leaves[part] = ChunkMap(functools.partial(self.read, part))
            level.append(leaves[part])
        while len(level) > 1:
            pairs: dict[tuple[int, int], ChunkMap] = {}
            higher = []
            for a, b in zip(level[::2], level[1::2], strict=False):
                key = (id(a), id(b))
                if key not in pairs:
                    pairs[key] = composed(a, b)
                higher.append(pairs[key])
            level = [*higher, *level[len(higher) * 2 :]]
        return level[0](start)[1]

    def counts(self, texts: list[str]) -> list[int]:
        """Tokens of each text. The strings of special tokens count as one token each, as the library has it by default."""
        extra = [0] * len(texts)
        parts, owner = [], []
        for i, text in enumerate(texts):
            cut = [text]
            for s in self.special:
                if s in text:
                    cut = [y for x in cut for y in x.split(s)]
            extra[i] = len(cut) - 1
            parts += cut
            owner += [i] * len(cut)
        get = self.known.__getitem__
        for i, found in zip(owner, pieces(parts), strict=True):
            extra[i] += sum(map(get, found))
        self.known.turn()
        return extra


@functools.cache
def transducer(path: str) -> MergeTransducer:
    return MergeTransducer(path)


def token_counts(docs: DataFrame, tokenizer_path: str, budget: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) of every row; one pass without a shuffle. The file is installed on every executor."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = transducer(tokenizer_path)
        for batch in batches:
            for part in slices(batch, 1, 2 << 20):
                texts = [t or "" for t in part.column(1).to_pylist()]
                n = tokenizer.counts(texts)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array([len(t.encode()) for t in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([x > budget for x in n], pa.bool_())],
                    ["id", "n_bytes", "n_tokens", "over_limit"],
                )

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, n_bytes long, n_tokens long, over_limit boolean").withColumnRenamed("id", id_col)
