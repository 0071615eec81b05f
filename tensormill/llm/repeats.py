"""Removal of byte strings that an earlier document holds, by suffix arrays over shards (operator 6).

A string of ``LENGTH`` bytes is removed from a document if it also starts in a document with a smaller id. Three steps find all of them.

1. Winnowed k-grams with k + w - 1 = LENGTH: equal strings have a common fingerprint at the same place. Occurrences go to buckets of
   fingerprints, packed as arrays, with a digest of the context that holds all strings around the place. Among occurrences with
   equal contexts (equal in 128 bits of fingerprint and digest) the smallest id keeps its strings and all others lose them. A task decides that
   among its own occurrences first and sends on only the smallest id of each context, so a passage of very many documents reaches its bucket once a task.
2. Where a fingerprint has several contexts, the first document of each sends the bytes of its context to a shard. The shard's suffix array
   is built by induced sorting; permuted common prefixes, capped at LENGTH, join equal strings, whose smallest id keeps them.
3. The runs to be removed are gathered per document and cut out of its bytes.

Defined results: null text is empty; texts under LENGTH bytes stay; strings that repeat within a document stay; rows with equal ids do not
remove from each other; a null id is larger than any other; an empty table gives an empty result; further columns are ignored. A very long text is
read in overlapping stretches, so that the arrays of a task, about eighty times their bytes, stay small.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import Kept, byte_size, lean, slices
from tensormill.llm.forest import mixed
from tensormill.llm.induced import capped_common_prefixes, suffix_array

LENGTH, GRAM = 50, 20
SPAN = LENGTH - GRAM  # strings around a place start up to so many bytes before it
#: Bytes of text for each bucket of fingerprints.
BUCKET_BYTES = 8 << 20
BROADCAST_BYTES = 16 << 20
#: Bytes of text that a task works on at a time; the arrays of a step take about eighty times as much.
SLICE_BYTES = 1 << 20
LOW = np.uint64(0xFFFFFFFFFFFF)
NO_ID = (1 << 63) - 1
MULTIPLIER = 0xD6E8FEB86659FD93

PRINT = np.dtype([("print", "<u8"), ("context", "<u8"), ("id", "<i8"), ("row", "<i8"), ("at", "<u4"), ("left", "<u4"), ("right", "<u4")])
#: A string around a place holds the HALF bytes before its gram or those after it, or both.
HALF = SPAN // 2


def power(n: int) -> np.uint64:
    return np.uint64(pow(MULTIPLIER, n, 1 << 64))


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """Mixed hash of the GRAM bytes from each place."""
    one = data.astype(np.uint64) + np.uint64(1)
    two = one[:-1] * power(1) + one[1:]
    four = two[:-2] * power(2) + two[2:]
    eight = four[:-4] * power(4) + four[4:]
    sixteen = eight[:-8] * power(8) + eight[8:]
    return mixed(sixteen[:-4] * power(4) + four[16:])


def doubled(values: np.ndarray, width: int, pick) -> np.ndarray:
    """Sliding minimum or maximum over ``width`` neighbours."""
    span = 1
    while span < width:
        shift = min(span, width - span)
        values = pick(values[:-shift], values[shift:])
        span += shift
    return values


def winnowed(texts: list[bytes]) -> tuple[np.ndarray, ...]:
    """(text number, place in the text, fingerprint, digests of the context and of its left and right half) of every winnowed k-gram.

    A half that would cross an end of the text has digest 0: no string of the text holds it.
    """
    sizes = np.array([len(t) for t in texts])
    ends = np.cumsum(sizes)
    data = np.frombuffer(b"".join(texts), np.uint8)
    n = len(data)
    if n < LENGTH:
        return (np.zeros(0, np.int64),) * 2 + (np.zeros(0, np.uint64),) * 4
    grams = gram_hashes(data)
    least = doubled(grams, SPAN + 1, np.minimum)
    # strings that cross the end of a text do not count
    owner = np.repeat(np.arange(len(texts)), sizes)
    inside = owner[: len(least)] == owner[LENGTH - 1 :]
    low = np.where(inside, least, np.uint64(0))
    padded = np.concatenate([np.zeros(SPAN, np.uint64), low, np.zeros(SPAN, np.uint64)])
    chosen = np.flatnonzero(doubled(padded, SPAN + 1, np.maximum) == grams)
    text = owner[chosen]
    start, stop = (ends - sizes)[text], ends[text]
    a, c = np.maximum(start, chosen - SPAN), np.minimum(stop - GRAM, chosen + SPAN)
    context = mixed(((chosen - a) * 128 + (c - a)).astype(np.uint64) + np.uint64(1))
    for k in range(4):
        context = mixed(context * np.uint64(MULTIPLIER) + grams[np.minimum(a + k * GRAM, c)])
    one = np.uint64(1)
    left = np.where(chosen - HALF >= start, mixed(grams[np.maximum(chosen - HALF, 0)] + one) >> np.uint64(32) | one, np.uint64(0))
    right = np.where(chosen + HALF + GRAM <= stop, mixed(grams[np.minimum(chosen + HALF, len(grams) - 1)] + one) >> np.uint64(32) | one, np.uint64(0))
    return text, chosen - start, grams[chosen], context, left, right


#: Bytes around a stretch of a long text that decide about its places: two windows and a string.
LAP = 2 * SPAN + 2 * LENGTH


def winnowed_parts(texts: list[bytes], most: int = SLICE_BYTES) -> Iterator[tuple[np.ndarray, ...]]:
    """``winnowed`` in parts of about ``most`` bytes; a longer text is cut into stretches that overlap, each with the places of its own middle."""
    pieces: list[tuple[int, int, bytes, int, int]] = []  # (text number, offset, bytes, first place, place after the last)
    for i, text in enumerate(texts):
        for s in range(0, max(len(text), 1), most):
            low, high = max(0, s - LAP), min(len(text), s + most + LAP)
            pieces.append((i, low, text[low:high], s - low, min(s + most, len(text)) - low))
    at = 0
    while at < len(pieces):
        size, stop = len(pieces[at][2]), at + 1
        while stop < len(pieces) and size + len(pieces[stop][2]) <= most:
            size, stop = size + len(pieces[stop][2]), stop + 1
        part, at = pieces[at:stop], stop
        piece, place, *rest = winnowed([p[2] for p in part])
        number, offset, first, last = (np.array([p[k] for p in part], np.int64)[piece] for k in (0, 1, 3, 4))
        own = (place >= first) & (place < last)
        yield number[own], (place + offset)[own], *(x[own] for x in rest)


def packed(rows: np.ndarray, bucket: np.ndarray) -> pa.RecordBatch:
    """One row (bucket, data) for each bucket; data is a packed array of records, field after field."""
    order = np.argsort(bucket, kind="stable")
    keys = bucket[order]
    cut = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, np.int64)
    parts = [rows[order[a:b]] for a, b in zip(cut, [*cut[1:], len(keys)], strict=True)]
    data = [b"".join(np.ascontiguousarray(p[f]).tobytes() for f in rows.dtype.names) for p in parts]
    return pa.RecordBatch.from_arrays([pa.array(keys[cut].astype(np.int64)), pa.array(data, pa.binary())], ["bucket", "data"])


def unpacked(data: bytes, kind: np.dtype) -> np.ndarray:
    n = len(data) // kind.itemsize
    out, at = np.empty(n, kind), 0
    for f in kind.names:
        size = kind[f].itemsize * n
        out[f] = np.frombuffer(data, kind[f], n, at)
        at += size
    return out


#: A row is known by its id and a hash of its text.
RUN = np.dtype([("id", "<i8"), ("row", "<i8"), ("start", "<u4"), ("stop", "<u4")])
#: ``side`` has a bit for each half that another document has too: 1 for the left one, 2 for the right one.
ASK = np.dtype([("row", "<i8"), ("id", "<i8"), ("at", "<u4"), ("print", "<u8"), ("side", "u1")])


def merged_runs(start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of runs, in order."""
    order = np.argsort(start, kind="stable")
    start, stop = start[order], np.maximum.accumulate(stop[order])
    fresh = np.r_[True, start[1:] > stop[:-1]]
    last = np.r_[np.flatnonzero(fresh)[1:] - 1, len(start) - 1]
    return start[fresh], stop[last]


#: Contexts that a task met several times and remembers, with the smallest id of each.
REMEMBERED = 100_000


def own_repeats(rows: np.ndarray, known: dict[tuple[int, int], int]) -> tuple[np.ndarray, np.ndarray]:
    """(runs of occurrences whose context a smaller id of the same task has, the other occurrences).

    ``known`` has the smallest id of contexts that were repeated before; it may forget, which leaves more to the buckets.
    """
    gone = np.zeros(len(rows), bool)
    # a context that is neither remembered nor here twice decides nothing
    order = np.argsort(rows["print"])
    p = rows["print"][order]
    asked = np.zeros(len(rows), bool)
    asked[1:] = p[1:] == p[:-1]
    asked[:-1] |= asked[1:].copy()
    if known:
        prints = np.fromiter((k[0] for k in known), np.uint64, len(known))
        prints.sort()
        at = np.minimum(np.searchsorted(prints, p), len(prints) - 1)
        asked |= prints[at] == p
    order = order[asked]
    if len(order):
        p, c, i = (rows[f][order] for f in ("print", "context", "id"))
        inner = np.lexsort((i, c, p))
        order, p, c, i = order[inner], p[inner], c[inner], i[inner]
        cut = np.flatnonzero(np.r_[True, (p[1:] != p[:-1]) | (c[1:] != c[:-1])])
        sizes = np.diff(np.r_[cut, len(order)])
        first = i[cut].copy()
        keys = list(zip(p[cut].tolist(), c[cut].tolist(), strict=True))
        for k, key in enumerate(keys):
            first[k] = min(first[k], known.get(key, NO_ID))
        if len(known) > REMEMBERED:
            known.clear()
        known.update((keys[k], int(first[k])) for k in np.flatnonzero(sizes > 1).tolist())
        gone[order] = i > np.repeat(first, sizes)
    # the others stay in the order of their texts, in which they take less room
    return runs_of(rows[gone]), rows[~gone]


def runs_of(rows: np.ndarray) -> np.ndarray:
    """The runs of whole contexts."""
    runs, at = np.empty(len(rows), RUN), rows["at"].astype(np.int64)
    runs["id"], runs["row"], runs["start"], runs["stop"] = rows["id"], rows["row"], np.maximum(at - SPAN, 0), at + LENGTH
    return runs


def shared_prints(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs that whole contexts decide, and the occurrences whose bytes are needed."""
    # most fingerprints occur once
    order = np.argsort(rows["print"])
    twice = rows["print"][order[1:]] == rows["print"][order[:-1]]
    rows = rows[order[np.r_[False, twice] | np.r_[twice, False]]] if len(rows) > 1 else rows[:0]
    if not len(rows):
        return np.empty(0, RUN), np.empty(0, ASK)
    rows = rows[np.lexsort((rows["id"], rows["context"], rows["print"]))]
    p, c, i = rows["print"], rows["context"], rows["id"]
    new_print = np.r_[True, p[1:] != p[:-1]]
    new_context = new_print | np.r_[True, c[1:] != c[:-1]]
    group, variant = np.cumsum(new_print) - 1, np.cumsum(new_context) - 1
    first = i[np.flatnonzero(new_context)]
    gone = i > first[variant]
    runs = runs_of(rows[gone])
    variants = np.bincount(group[new_context])
    lowest, highest = np.minimum.reduceat(i, np.flatnonzero(new_print)), np.maximum.reduceat(i, np.flatnonzero(new_print))
    need = np.flatnonzero(~gone & ((variants > 1) & (lowest < highest))[group])
    # two contexts have a string in common only if they have a half in common
    alike = np.zeros(len(need), np.uint8)
    for bit, half in ((1, "left"), (2, "right")):
        value, owner, of = rows[half][need], group[need], i[need]
        order = np.lexsort((of, value, owner))
        value, owner, of = value[order], owner[order], of[order]
        cut = np.flatnonzero(np.r_[True, (value[1:] != value[:-1]) | (owner[1:] != owner[:-1])]) if len(need) else np.zeros(0, np.int64)
        if len(cut):
            several = (np.minimum.reduceat(of, cut) < np.maximum.reduceat(of, cut)) & (value[cut] > 0)
            alike[order] |= np.repeat(several, np.diff(np.r_[cut, len(need)])) * np.uint8(bit)
    need, side = need[alike > 0], alike[alike > 0]
    asks = np.empty(len(need), ASK)
    asks["side"] = side
    for f in ("row", "id", "at", "print"):
        asks[f] = rows[f][need]
    return runs, asks


def asked_bytes(place: int, side: int) -> tuple[int, int]:
    """Where the strings around a place that may be elsewhere begin and end: with one half shared, only strings that hold it."""
    low = place - (SPAN if side & 1 else HALF)
    return max(0, low), place + (LENGTH if side & 2 else LENGTH - HALF)


def shard_runs(rows: list[int], ids: list[int], places: list[int], contexts: list[bytes]) -> np.ndarray:
    """Runs of strings that a smaller id holds too, from the suffix array of the contexts."""
    sizes = np.array([len(c) for c in contexts])
    # contexts end in a character of their own; the whole ends in the unique smallest
    text = np.full(int(sizes.sum()) + len(contexts) + 1, 1, np.int64)
    text[-1] = 0
    starts = np.cumsum(sizes + 1) - sizes - 1
    inner = np.arange(int(sizes.sum())) + np.repeat(np.arange(len(contexts)), sizes)
    text[inner] = np.frombuffer(b"".join(contexts), np.uint8).astype(np.int64) + 2
    owner = np.repeat(np.arange(len(contexts)), sizes + 1)
    sa = suffix_array(text, 258)
    offset = np.arange(len(owner)) - starts[owner]
    whole = np.zeros(len(text), bool)
    whole[: len(owner)] = offset + LENGTH <= sizes[owner]
    of = np.asarray(ids, np.int64)
    # equal strings are neighbours in the array, and between two of them there is nothing else
    found = sa[whole[sa]]
    if not len(found):
        return np.empty(0, RUN)
    group = np.cumsum(capped_common_prefixes(text, found, LENGTH)[found] < LENGTH)
    cut = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    first = np.minimum.reduceat(of[owner[found]], cut)
    gone = found[of[owner[found]] > np.repeat(first, np.diff(np.r_[cut, len(found)]))]
    runs = np.empty(len(gone), RUN)
    at = np.asarray(places, np.int64)[owner[gone]] + offset[gone]
    runs["id"], runs["row"], runs["start"], runs["stop"] = of[owner[gone]], np.asarray(rows, np.int64)[owner[gone]], at, at + LENGTH
    return runs


def compact(runs: np.ndarray) -> np.ndarray:
    """Merges the runs of each row."""
    if not len(runs):
        return runs
    runs, cut = by_rows(runs)
    out = []
    for a, b in zip(cut, [*cut[1:], len(runs)], strict=True):
        start, stop = merged_runs(runs["start"][a:b], runs["stop"][a:b])
        part = np.empty(len(start), RUN)
        part["id"], part["row"], part["start"], part["stop"] = runs["id"][a], runs["row"][a], start, stop
        out.append(part)
    return np.concatenate(out)


def by_rows(records: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Records in the order of their rows, and where each row begins."""
    records = records[np.lexsort((records["id"], records["row"]))]
    row, i = records["row"], records["id"]
    return records, np.flatnonzero(np.r_[True, (row[1:] != row[:-1]) | (i[1:] != i[:-1])])


def remove_repeats(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept_sha256) of every row, and the remaining bytes as ``kept`` on demand."""
    kept = Kept(spark)
    # rows equal in id and text are alike
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumns({"row": F.xxhash64("text"), "known_id": F.coalesce("id", F.lit(NO_ID))})
    total = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_buckets = max(96, total // BUCKET_BYTES)

    def kinds_of(*found: tuple[int, np.ndarray, str]) -> Iterator[pa.RecordBatch]:
        """Records of each kind, packed by the bucket of a field."""
        for kind, rows, field in found:
            if len(rows):
                out = packed(rows, (rows[field].view(np.uint64) % np.uint64(n_buckets)).astype(np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(out.num_rows, kind, np.int32)), *out.columns], ["kind", "bucket", "data"])

    @lean
    def occurrences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[tuple[int, int], int] = {}
        for batch in batches:
            for part in slices(batch, 2, SLICE_BYTES):
                ids, hashes = part.column(0).to_numpy(), part.column(1).to_numpy()
                for text, at, prints, context, left, right in winnowed_parts([t.encode() for t in part.column(2).to_pylist()]):
                    rows = np.empty(len(text), PRINT)
                    rows["print"], rows["context"], rows["id"], rows["row"], rows["at"] = prints, context, ids[text], hashes[text], at
                    rows["left"], rows["right"] = left, right
                    runs, rows = own_repeats(rows, known)
                    yield from kinds_of((0, compact(runs), "row"), (2, rows, "print"))

    @lean
    def decided(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[bytes]] = {}
        for batch in batches:
            done = pc.not_equal(batch.column(0), 2)
            if pc.any(done).as_py():  # runs pass through
                yield batch.filter(done)
            left = batch.filter(pc.equal(batch.column(0), 2))
            for bucket, data in zip(left.column(1).to_pylist(), left.column(2), strict=True):
                held.setdefault(bucket, []).append(data.as_py())
        for bucket in list(held):
            runs, asks = shared_prints(np.concatenate([unpacked(d, PRINT) for d in held.pop(bucket)]))
            yield from kinds_of((0, compact(runs), "row"), (1, asks, "row"))

    parts = texts.select("known_id", "row", "text").mapInArrow(occurrences, "kind int, bucket long, data binary").repartition(n_buckets, "bucket")
    first = kept.put(parts.mapInArrow(decided, "kind int, bucket long, data binary"), "first")

    def by_row(kind: np.dtype, fields: list[str]):
        @lean
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [unpacked(d.as_py(), kind) for batch in batches for d in batch.column(0)]
            if not held:
                return
            rows = np.concatenate(held)
            rows, cut = by_rows(compact(rows) if kind is RUN else rows)
            stops = [*cut[1:], len(rows)]
            for lo in range(0, len(cut), 2000):
                pairs = list(zip(cut[lo : lo + 2000], stops[lo : lo + 2000], strict=True))
                at = cut[lo : lo + 2000]
                yield pa.RecordBatch.from_arrays([pa.array(rows["id"][at]), pa.array(rows["row"][at]), *(pa.array([np.ascontiguousarray(rows[f][a:b]).tobytes() for a, b in pairs], pa.binary()) for f in fields)], ["id_key", "row_key", *fields])

        return run

    def same(found: DataFrame):
        return (texts.row == found.row_key) & (texts.known_id == found.id_key)

    def small(frame: DataFrame) -> DataFrame:
        return F.broadcast(frame) if byte_size(frame) <= BROADCAST_BYTES else frame

    asked = first.filter("kind = 1").select("data", "bucket").repartition(n_buckets, "bucket").select("data")
    asks = kept.put(asked.mapInArrow(by_row(ASK, ["at", "print", "side"]), "id_key long, row_key long, at binary, print binary, side binary"), "asks")

    @lean
    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 2, SLICE_BYTES):
                out: dict[int, tuple[list, list, list, list]] = {}
                for i, row, text, at, prints, side in zip(*(part.column(j).to_pylist() for j in range(6)), strict=True):
                    data = text.encode()
                    for place, p, sides in zip(np.frombuffer(at, "<u4").tolist(), np.frombuffer(prints, "<u8").tolist(), side, strict=True):
                        low, high = asked_bytes(place, sides)
                        held = out.setdefault(p % n_buckets, ([], [], [], []))
                        for own, value in zip(held, (row, i, low, data[low:high]), strict=True):
                            own.append(value)
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(list(out), pa.int64()), *(pa.array([v[j] for v in out.values()], pa.list_(k)) for j, k in enumerate(kinds))], ["bucket", "rows", "ids", "places", "contexts"])

    @lean
    def sharded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[list, list, list, list]] = {}
        for batch in batches:
            for bucket, *values in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                for own, value in zip(held.setdefault(bucket, ([], [], [], [])), values, strict=True):
                    own.extend(value)
        for bucket in list(held):
            runs = compact(shard_runs(*held.pop(bucket)))
            if len(runs):
                yield from kinds_of((0, runs, "row"))

    known = texts.join(small(asks), same(asks)).select("known_id", "row", "text", "at", "print", "side").dropDuplicates(["row", "known_id"])
    shards = known.mapInArrow(contexts, "bucket long, rows array<long>, ids array<long>, places array<long>, contexts array<binary>").repartition(n_buckets, "bucket")
    second = kept.put(shards.mapInArrow(sharded, "kind int, bucket long, data binary").select("bucket", "data"), "second")
    both = first.filter("kind = 0").select("bucket", "data").union(second).repartition(n_buckets, "bucket").select("data")
    runs = kept.put(both.mapInArrow(by_row(RUN, ["start", "stop"]), "id_key long, row_key long, start binary, stop binary"), "runs")
    kept.drop("first", "asks", "second")

    @lean
    def removed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 1, 2 * SLICE_BYTES):
                columns: list[list] = [[], [], [], [], []]
                for text, start, stop in zip(*(part.column(j).to_pylist() for j in (1, 2, 3)), strict=True):
                    data = text.encode()
                    gone, left, n = 0, data, 0
                    if start:
                        a, b = merged_runs(np.frombuffer(start, "<u4").astype(np.int64), np.minimum(np.frombuffer(stop, "<u4").astype(np.int64), len(data)))
                        gone, n = int((b - a).sum()), len(a)
                        left = b"".join(data[x:y] for x, y in zip([0, *b.tolist()], [*a.tolist(), len(data)], strict=True))
                    for own, value in zip(columns, (len(data), gone, n, hashlib.sha256(left).hexdigest(), left), strict=True):
                        own.append(value)
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
                used = 5 if with_text else 4
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, k) for c, k in zip(columns[:used], kinds[:used], strict=True))], ["id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: used + 1])

    joined = texts.join(small(runs), same(runs), "left").select("id", "text", "start", "stop")
    schema = "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_text
    return joined.mapInArrow(removed, schema).withColumnRenamed("id", id_col)
