"""Byte-level encoding and decoding with a hierarchical-bitmap rank queue (operator 9).

A pre-token's bytes form a linked list. Each possible merge goes into the bucket of its rank; a bitmap with a
word level, a level over the words and a top word tells the lowest rank with entries by three find-first-set
steps, whatever the length of the pre-token. An entry whose pair has changed meanwhile is stale and skipped.
Within a rank, merges go from the left. The pre-tokens
of a batch that are not yet known share one queue.

Defined results: null is encoded as the empty text, without ids. Rows that repeat and a table without rows need
nothing special; further columns of the input are ignored. Decoding gives the bytes of the text exactly.
"""

from __future__ import annotations

import base64
import functools
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tensormill.llm.common import Recent, lean, slices
from tensormill.llm.splitting import pieces

#: Bytes of a worker's table of pre-tokens.
TABLE_BYTES = 56 << 20
BITS = 6


class RankQueue:
    """Buckets of positions by rank, with a bitmap in three levels over the ranks that have any."""

    def __init__(self, ranks: int):
        n = (ranks >> BITS) + 1
        self.low, self.mid, self.top = [0] * n, [0] * ((n >> BITS) + 1), 0
        self.buckets: dict[int, list[int]] = {}

    def push(self, rank: int, position: int) -> None:
        bucket = self.buckets.get(rank)
        if bucket is not None:
            bucket.append(position)
            return
        self.put(rank, [position])

    def put(self, rank: int, positions: list[int]) -> None:
        self.buckets[rank] = positions
        word = rank >> BITS
        self.low[word] |= 1 << (rank & 63)
        self.mid[word >> BITS] |= 1 << (word & 63)
        self.top |= 1 << (word >> BITS)

    def pop(self) -> tuple[int, list[int]] | None:
        """The lowest rank that has positions, and all of these."""
        if not self.top:
            return None
        high = (self.top & -self.top).bit_length() - 1
        bits = self.mid[high]
        word = high << BITS | (bits & -bits).bit_length() - 1
        bits = self.low[word]
        rank = word << BITS | (bits & -bits).bit_length() - 1
        self.low[word] &= bits - 1
        if not self.low[word]:
            self.mid[high] &= self.mid[high] - 1
            if not self.mid[high]:
                self.top &= self.top - 1
        return rank, self.buckets.pop(rank)


class QueueEncoder:
    """Ids of pre-tokens as little-endian bytes. A table of two generations keeps those that recur."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            pairs = [line.split() for line in f if line.strip()]
        self.ranks = {base64.b64decode(a): int(b) for a, b in pairs}
        self.tokens = {i: t for t, i in self.ranks.items()}
        self.queue = RankQueue(max(self.tokens))
        self.known = Recent(lambda piece: self.encode_pieces([piece])[0], TABLE_BYTES)

    def encode_many(self, words: list[bytes]) -> list[list[int]]:
        """The words share one linked list, cut between them, and one queue; no merge crosses a cut."""
        get, queue, data = self.ranks.get, self.queue, b"".join(words)
        buckets, push = queue.buckets, queue.push
        n = len(data)
        # node i holds data[i:end[i]]; the next node, if the word goes on, starts at end[i]
        end, before, last = list(range(1, n + 1)), list(range(-1, n - 1)), bytearray(n + 1)
        alive, at = bytearray(b"\1") * n, 0
        for w in words:
            if w:
                before[at] = -1
                at += len(w)
                last[at] = 1  # a cut
        last[n] = 1
        for i in range(n - 1):
            if not last[i + 1] and (r := get(data[i : i + 2])) is not None:
                b = buckets.get(r)
                if b is None:
                    push(r, i)
                else:
                    b.append(i)
        while (entry := queue.pop()) is not None:
            rank, places = entry
            places.sort()
            for turn, i in enumerate(places):
                if not alive[i]:
                    continue  # stale
                j = end[i]
                if last[j] or get(data[i : (k := end[j])]) != rank:
                    continue  # stale
                end[i], alive[j] = k, 0
                sooner = False
                if not last[k]:
                    before[k] = i
                    if (r := get(data[i : end[k]])) is not None:
                        push(r, i)
                        sooner = r < rank
                h = before[i]
                if h >= 0 and (r := get(data[h:k])) is not None:
                    push(r, h)
                    sooner = sooner or r < rank
                if sooner and turn + 1 < len(places):  # the lower rank goes first
                    queue.put(rank, places[turn + 1 :] + buckets.get(rank, []))
                    break
        out, i, ranks = [], 0, self.ranks
        for w in words:
            stop, ids = i + len(w), []
            while i < stop:
                ids.append(ranks[data[i : end[i]]])
                i = end[i]
            out.append(ids)
        return out

    def encode_pieces(self, texts: list[str]) -> list[bytes]:
        return [np.array(ids, "<u4").tobytes() for ids in self.encode_many([t.encode() for t in texts])]

    def encode_texts(self, texts: list[str]) -> list[bytes]:
        found, known = pieces(texts), self.known
        older = known.older
        missing = []
        for piece in set().union(*found):
            if piece not in known:
                if piece in older:
                    known.put(piece, older[piece])
                else:
                    missing.append(piece)
        for piece, ids in zip(missing, self.encode_pieces(missing), strict=True):
            known.put(piece, ids)
        out = [b"".join(map(known.__getitem__, x)) for x in found]
        known.turn()
        return out

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, "<u4").tolist()))


@functools.cache
def encoder(path: str) -> QueueEncoder:
    return QueueEncoder(path)


def encode_documents(docs: DataFrame, ranks_path: str, id_col: str = "doc_id", text_col: str = "text", digests: bool = False) -> DataFrame:
    """(id, ids array<int>) of every row, or with ``digests`` (id, n_tokens, ids_sha256, decoded_sha256) after a round trip."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(ranks_path)
        sha = lambda x: hashlib.sha256(x).hexdigest()
        for batch in batches:
            for part in slices(batch, 1, 2 << 20):
                ids = own.encode_texts([t or "" for t in part.column(1).to_pylist()])
                if digests:
                    yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(map(sha, ids), pa.string()), pa.array([sha(own.decode(x)) for x in ids], pa.string())], ["id", "n_tokens", "ids_sha256", "decoded_sha256"])
                else:
                    offsets = np.cumsum([0, *(len(x) // 4 for x in ids)])
                    values = pa.array(np.frombuffer(b"".join(ids), "<u4").astype(np.int32))
                    yield pa.RecordBatch.from_arrays([part.column(0), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), values)], ["id", "ids"])

    kind = docs.schema[id_col].dataType.simpleString()
    columns = "n_tokens long, ids_sha256 string, decoded_sha256 string" if digests else "ids array<int>"
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, {columns}").withColumnRenamed("id", id_col)


def decode_documents(encoded: DataFrame, ranks_path: str, id_col: str = "doc_id") -> DataFrame:
    """(id, data binary) from (id, ids)."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(ranks_path)
        for batch in batches:
            data = [own.decode(np.array(x or [], "<u4").tobytes()) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(data, pa.binary())], ["id", "data"])

    kind = encoded.schema[id_col].dataType.simpleString()
    return encoded.select(F.col(id_col).alias("id"), "ids").mapInArrow(run, f"id {kind}, data binary").withColumnRenamed("id", id_col)
