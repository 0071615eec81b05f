"""Near-duplicates by an LSH forest over MinHash signatures (operator 3).

Every distinct shingle set gets a signature of ``TREES`` labels with ``DEPTH`` MinHash values each. In each tree the labels are range
partitioned and sorted; neighbours whose labels have a common prefix of ``least_depth`` values or more are candidates. The depth adapts to the
region: where more than ``CROWD`` sets follow with a prefix, only the next set is looked at with it, and others only with a longer one. Of a set's
candidates those with the longest common prefixes over all trees are confirmed on full sets, in rounds that ask only between components.

What neighbours of a crowded region have not joined is searched to its end: in each region (a prefix of the least depth in a tree) that still holds
several components, the largest of them is dealt in blocks, each of which meets all sets of the others, and these meet each other in blocks. Pairs
whose signatures agree in the least share are confirmed on full sets within their block, but for those that links found there join already. So
the work on n near copies grows with n; it grows with the square only of the sets of a region that stay in components of their own.

Defined results: null or blank text has an empty set and links with nothing; rows with a null id have no component and are kept; of an id with
several texts each row has the component of its own text; equal rows get equal results; an empty table gives an empty result; further columns of
the input are ignored. Ties between candidates are broken by number and decide only what is asked first. A very long text is shingled to its end.
"""

from __future__ import annotations

import functools
import hashlib
import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tensormill.llm.common import Kept, byte_size, components, lean, slices

TREES, DEPTH = 12, 6
#: Neighbours looked at to one side in each tree, but in crowded regions, which are those where so many sets share a prefix; candidates of a set.
REACH, CROWD, CANDIDATES = 4, 8, 4
#: Best partners confirmed per set in the first and in a later round.
FIRST, LATER = 2, 4
#: A pair whose signatures agree in a share of values so many standard deviations below the threshold is no candidate.
DEVIATIONS = 4.5
#: A pair at the threshold has no common prefix of the least depth in any tree with this probability at most.
MISSED = 2e-5
BROADCAST_BYTES = 16 << 20
#: Words in a task's table.
WORD_TABLE = 100_000
#: Sets of a crowded region that are compared at a time, and about how many shingles they have at most.
BLOCK, BLOCK_SHINGLES = 512, 1 << 20


def least_depth(percent: int) -> int:
    """How many values two labels must share to be near each other (3 for 85 %, 2 for 80 %)."""
    return max([d for d in range(1, DEPTH + 1) if (1 - (percent / 100) ** d) ** TREES <= MISSED], default=1)


def least_share(percent: int) -> float:
    """The share of equal signature values that a candidate has at least (0.66 for 85 %, 0.59 for 80 %)."""
    p = percent / 100
    return p - DEVIATIONS * (p * (1 - p) / (TREES * DEPTH)) ** 0.5


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        out = self[word] = xxhash.xxh3_64_intdigest(word)
        return out


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finalizer of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str, hashes: WordHashes, size: int) -> np.ndarray:
    """Sorted distinct hashes of word shingles of the text with A-Z lower-cased."""
    words = text.encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    n = min(size, len(h))
    total = np.full(len(h) - n + 1, n if n < size else 0, np.uint64)
    for i in range(n):
        total = mixed(total + h[i : len(h) - n + 1 + i] * np.uint64(2 * i + 1))
    return np.unique(total)


@functools.cache
def coefficients() -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(2024)
    draw = lambda: rng.integers(1, 1 << 63, TREES * DEPTH, dtype=np.uint64)
    return draw() | np.uint64(1), draw()


def signature(values: np.ndarray) -> np.ndarray:
    """32-bit MinHash values, tree after tree."""
    a, b = coefficients()
    out = np.full(len(a), np.uint64(0xFFFFFFFFFFFFFFFF))
    for s in range(0, len(values), 4096):
        block = values[s : s + 4096]
        out = np.minimum(out, (a[:, None] * block[None, :] + b[:, None]).min(1))
    return (mixed(out) >> np.uint64(32)).astype(">u4")


def signatures(docs: DataFrame, size: int) -> DataFrame:
    """(id, n_shingles, set_key, sig, text_key) of every row; ``docs`` has id, text and text_key."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in batches:
            for part in slices(batch, 1):
                if len(hashes) > WORD_TABLE:
                    hashes.clear()
                sets = [shingle_set(t or "", hashes, size) for t in part.column(1).to_pylist()]
                keys = [key_of(s.tobytes()) if len(s) else None for s in sets]
                sigs = [signature(s).tobytes() if len(s) else None for s in sets]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(map(len, sets), pa.int64()), pa.array(keys, pa.binary()), pa.array(sigs, pa.binary()), part.column(2)], ["id", "n_shingles", "set_key", "sig", "text_key"])

    return docs.select("id", "text", "text_key").mapInArrow(run, "id long, n_shingles long, set_key binary, sig binary, text_key long")


def regions(nodes: DataFrame, depth: int) -> DataFrame:
    """(region, tree, label, node) of those labels whose first values occur twice: no other can have a partner."""
    width = 4 * DEPTH
    rows = nodes.select("node", "sig", F.explode(F.sequence(F.lit(0), F.lit(TREES - 1))).alias("tree"))
    label = F.substring("sig", F.col("tree") * width + 1, F.lit(width))
    rows = rows.select("tree", label.alias("label"), "node")
    first = F.xxhash64("tree", F.substring("label", 1, 4 * depth)).alias("region")
    rows = rows.select(first, "tree", "label", "node")
    crowd = rows.groupBy("region").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("region")
    return rows.join(crowd, "region", "left_semi")


def neighbours(rows: DataFrame, depth: int) -> DataFrame:
    """(a, b, reach): pairs near each other in some tree, a < b, with the sum of the lengths of their common prefixes."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tail: tuple = (np.zeros(0, np.int64), np.zeros((0, DEPTH), ">u4"), np.zeros(0, np.int64))
        for batch in itertools.chain(batches, [None]):
            if batch is None:  # what follows the end shares nothing
                new = (np.full(CROWD, -1), np.zeros((CROWD, DEPTH), ">u4"), np.zeros(CROWD, np.int64))
            else:
                new = (batch.column(0).to_numpy(), np.frombuffer(b"".join(batch.column(1).to_pylist()), ">u4").reshape(-1, DEPTH), batch.column(2).to_numpy())
            tree, label, node = (np.concatenate([x, y]) for x, y in zip(tail, new, strict=True))
            n = max(len(node) - CROWD, 0)

            def prefix(step: int, tree=tree, label=label, n=n) -> np.ndarray:
                """Common prefixes of the first n rows with those so many rows on."""
                other = slice(step, step + n)
                return np.cumprod(label[:n] == label[other], 1).sum(1) * (tree[:n] == tree[other])

            crowded = prefix(CROWD)
            out = []
            for step in range(1, REACH + 1):
                deep = prefix(step)
                hit = (deep >= depth) & ((step == 1) | (deep > crowded))
                out.append((node[:n][hit], node[step : step + n][hit], deep[hit]))
            a, b, deep = (np.concatenate(x) for x in zip(*out, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b)), pa.array(deep.astype(np.int64))], ["a", "b", "reach"])
            tail = tree[n:], label[n:], node[n:]

    ordered = rows.select("tree", "label", "node").repartitionByRange("tree", "label", "node").sortWithinPartitions("tree", "label", "node")
    near = ordered.mapInArrow(run, "a long, b long, reach long").groupBy("a", "b").agg(F.sum("reach").alias("reach"))
    # the rest is left to the search of the regions
    return best(near.withColumnRenamed("reach", "share"), CANDIDATES)


def agreeing(pairs: DataFrame, nodes: DataFrame, least: float) -> DataFrame:
    """Adds the share of equal signature values and leaves out pairs that cannot be similar."""
    sig = lambda side: nodes.select(F.col("node").alias(side), F.col("sig").alias(f"sig_{side}"))

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), ">u4").reshape(-1, TREES * DEPTH) for i in (2, 3))
            share = (x == y).mean(1)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(share)], ["a", "b", "share"]).filter(pa.array(share >= least))

    return pairs.join(sig("a"), "a").join(sig("b"), "b").select("a", "b", "sig_a", "sig_b").mapInArrow(run, "a long, b long, share double")


def dealt(rows: DataFrame, found: DataFrame) -> DataFrame:
    """(key, node, component, mine): the sets of each region that holds several components, dealt over pairs of blocks.

    ``found`` has node, component and n_shingles. Blocks of the region's largest component meet all blocks of the others, and these each other.
    A pair of blocks is one key; ``mine`` is the block of the row.
    """
    own = rows.select("region", "node").join(found, "node")
    sizes = own.groupBy("region", "component").agg(F.count(F.lit(1)).alias("n"), F.sum("n_shingles").alias("shingles"))
    crowd = sizes.groupBy("region").agg(F.count(F.lit(1)).alias("parts"), F.sum("n").alias("n"), F.sum("shingles").alias("shingles"), F.max(F.struct("n", "shingles", "component")).alias("top")).filter("parts > 1")
    blocks = lambda n, shingles: F.ceil(F.greatest(n / BLOCK, shingles / BLOCK_SHINGLES)).cast("int")
    crowd = crowd.select("region", F.col("top.component").alias("top"), blocks(F.col("top.n"), F.col("top.shingles")).alias("large"), blocks(F.col("n") - F.col("top.n"), F.col("shingles") - F.col("top.shingles")).alias("small"))
    spread = own.join(crowd, "region").withColumn("main", F.col("component") == F.col("top"))
    block = F.when(F.col("main"), -1 - F.pmod(F.xxhash64("node"), F.col("large"))).otherwise(F.pmod(F.xxhash64("node"), F.col("small"))).cast("int")
    # blocks of the main component have negative numbers and meet only the others
    others = F.when(F.col("main"), F.sequence(F.lit(0), F.col("small") - 1)).otherwise(F.sequence(-F.col("large"), F.col("small") - 1))
    spread = spread.select("region", "node", "component", block.alias("mine"), F.explode(others).alias("other"))
    return spread.select(F.xxhash64("region", F.least("mine", "other"), F.greatest("mine", "other")).alias("key"), "node", "component", "mine")


def grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[list]:
    """The columns of each group of rows with an equal first column; rows come sorted by it."""
    tail: list | None = None
    for batch in itertools.chain(batches, [None]):
        if batch is None:
            now = tail
        else:
            now = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(batch.num_columns)]
            now = now if tail is None else [np.concatenate([x, y]) for x, y in zip(tail, now, strict=True)]
        if now is None or not len(now[0]):
            continue
        cut = [*np.flatnonzero(np.r_[True, now[0][1:] != now[0][:-1]]), len(now[0])]
        # the last group may go on in the next batch
        if batch is not None:
            tail = [x[cut[-2] :] for x in now]
            cut.pop()
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            yield [x[a:b] for x in now]


def open_partners(component: np.ndarray, mine: np.ndarray, sig: np.ndarray, i: int, least: float) -> np.ndarray:
    """The rows after row i that may be similar to it and are in another component; of two blocks only pairs across them."""
    may = component[i + 1 :] != component[i]
    if (mine != mine[0]).any():
        may &= mine[i + 1 :] != mine[i]
    rest = i + 1 + np.flatnonzero(may)
    return rest[(sig[rest] == sig[i]).mean(1) >= least] if len(rest) else rest


def unpacked(sigs: np.ndarray) -> np.ndarray:
    return np.frombuffer(b"".join(sigs), ">u4").reshape(-1, TREES * DEPTH)


def still_open(keyed: DataFrame, nodes: DataFrame, least: float) -> DataFrame:
    """Those rows of ``keyed`` that have a likely partner of another component under their key."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, node, component, mine, sigs in grouped(batches):
            sig, hit = unpacked(sigs), np.zeros(len(node), bool)
            for i in range(len(node) - 1):
                partners = open_partners(component, mine, sig, i, least)
                hit[partners] = True
                hit[i] |= len(partners) > 0
            if hit.any():
                yield pa.RecordBatch.from_arrays([pa.array(x[hit]) for x in (key, node, component, mine)], ["key", "node", "component", "mine"])

    sorted_rows = keyed.join(nodes, "node").select("key", "node", "component", "mine", "sig").repartition("key").sortWithinPartitions("key")
    return sorted_rows.mapInArrow(run, "key long, node long, component long, mine int")


def crossing_links(left: DataFrame, nodes: DataFrame, sets: DataFrame, percent: int, least: float) -> DataFrame:
    """(a, b): similar pairs that join the components of each key as far as any of its likely pairs do."""

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, node, component, mine, sigs, values in grouped(batches):
            sig = unpacked(sigs)
            sizes = np.array([len(v) // 8 for v in values])
            starts = np.cumsum(sizes) - sizes
            _, shingles = np.unique(np.frombuffer(b"".join(values), np.uint64), return_inverse=True)
            present = np.zeros(len(shingles), bool)
            component, out = component.copy(), []
            for i in range(len(node) - 1):
                partners = open_partners(component, mine, sig, i, least)
                if not len(partners):
                    continue
                own = shingles[starts[i] : starts[i] + sizes[i]]
                present[own] = True
                shared = np.array([np.count_nonzero(present[shingles[starts[j] : starts[j] + sizes[j]]]) for j in partners])
                present[own] = False
                for j in partners[100 * shared >= percent * (sizes[partners] + sizes[i] - shared)]:
                    if component[j] != component[i]:
                        out.append((min(node[i], node[j]), max(node[i], node[j])))
                        component[component == component[j]] = component[i]
            if out:
                a, b = np.array(out, np.int64).T
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    whole = left.join(nodes, "node").join(sets, "node").select("key", "node", "component", "mine", "sig", "values")
    return whole.repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long")


def best(pairs: DataFrame, most: int) -> DataFrame:
    """(a, b) of those pairs that are among the best of one of their sides."""
    both = pairs.select("a", "b", "share").union(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "share"))
    place = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("share"), "b"))
    top = both.withColumn("place", place).filter(F.col("place") <= most)
    return top.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def confirmed(edges: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those edges whose sets are similar enough."""
    side = lambda s: sets.select(F.col("node").alias(s), F.col("values").alias(f"values_{s}"))

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, 2, 8 << 20):
                good = []
                for x, y in zip(part.column(2), part.column(3), strict=True):
                    u, v = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                    both = np.concatenate([u, v])
                    both.sort()
                    shared = int((both[1:] == both[:-1]).sum())
                    good.append(100 * shared >= percent * (len(both) - shared))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1)], ["a", "b"]).filter(pa.array(good, pa.bool_()))

    joined = edges.join(side("a"), "a").join(side("b"), "b")
    return joined.select("a", "b", "values_a", "values_b").mapInArrow(run, "a long, b long")


def full_sets(docs: DataFrame, wanted: DataFrame, size: int) -> DataFrame:
    """(node, values) of the wanted nodes (node, id, set_key)."""
    small = F.broadcast(wanted) if byte_size(wanted) <= BROADCAST_BYTES else wanted

    @lean
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in batches:
            for part in slices(batch, 2):
                if len(hashes) > WORD_TABLE:
                    hashes.clear()
                sets = [shingle_set(t or "", hashes, size).tobytes() for t in part.column(2).to_pylist()]
                # an id may have several texts
                same = [key_of(s) == k for s, k in zip(sets, part.column(1).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sets, pa.binary())], ["node", "values"]).filter(pa.array(same, pa.bool_()))

    return docs.join(small, "id").select("node", "set_key", "text").mapInArrow(run, "node long, values binary").dropDuplicates(["node"])


def key_of(values: bytes) -> bytes:
    return hashlib.blake2b(values, digest_size=16).digest()


def numbered(kept: Kept, groups: DataFrame) -> DataFrame:
    """Adds the node of each distinct set: its smallest id, or, for all but one of the sets with that id, a number below zero."""
    twins = kept.put(groups.groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.min("set_key").alias("first_key")).filter("n > 1").select("id", "first_key"), "twins")
    few = F.broadcast(twins) if byte_size(twins) <= BROADCAST_BYTES else twins
    other = F.col("first_key").isNotNull() & (F.col("first_key") != F.col("set_key"))
    number = F.when(other, -1 - F.shiftrightunsigned(F.xxhash64("set_key"), 1)).otherwise(F.col("id"))
    return groups.join(few, "id", "left").withColumn("node", number).drop("first_key")


def near_duplicates(spark: SparkSession, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 3, percent: int = 85) -> DataFrame:
    """(id, n_shingles, component_id, kept, text_key) of every row; ``text_key`` is xxhash64 of the text."""
    kept, depth, least = Kept(spark), least_depth(percent), least_share(percent)
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("text_key"))
    sigs = kept.put(signatures(texts, size), "sigs")
    full = sigs.filter(F.col("set_key").isNotNull() & F.col("id").isNotNull())
    # one node for each distinct set
    each = kept.put(full.groupBy("set_key").agg(F.min("id").alias("id"), F.first("sig").alias("sig"), F.first("n_shingles").alias("n_shingles")), "each")
    groups = kept.put(numbered(kept, each), "groups")
    nodes = groups.select("node", "sig", "n_shingles")
    rows = kept.put(regions(nodes, depth), "regions")
    pairs = kept.put(agreeing(neighbours(rows, depth), nodes, least), "pairs")
    keys = groups.select("node", "id", "set_key")
    met = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()
    wanted = kept.put(keys.join(met, "node", "left_semi"), "wanted")
    sets = kept.put(full_sets(texts, wanted, size), "sets")
    asked = kept.put(best(pairs, FIRST), "asked-0")
    all_links, turn = kept.put(confirmed(asked, sets, percent), "links-0"), 0
    while True:
        found = kept.put(components(kept, wanted.select("node"), all_links, f"turn-{turn}"), f"found-{turn}")
        comp = lambda s, f=found: f.select(F.col("node").alias(s), F.col("component").alias(f"component_{s}"))
        open_pairs = pairs.join(asked, ["a", "b"], "left_anti").join(comp("a"), "a").join(comp("b"), "b").filter("component_a != component_b").select("a", "b", "share")
        more = kept.put(best(open_pairs, LATER << (2 * turn)), f"asked-{turn + 1}")
        turn += 1
        if more.limit(1).count() == 0:
            break
        asked = asked.union(more)
        all_links = all_links.union(kept.put(confirmed(more, sets, percent), f"links-{turn}"))
    whole = nodes.select("node", "n_shingles").join(found, "node", "left").select("node", F.coalesce("component", "node").alias("component"), "n_shingles")
    signed = nodes.select("node", "sig")
    left = kept.put(still_open(dealt(rows, whole), signed, least), "open")
    extra = kept.put(keys.join(left.select("node").distinct(), "node", "left_semi").join(wanted, "node", "left_anti"), "extra")
    if extra.limit(1).count():
        wanted, sets = wanted.union(extra), sets.union(kept.put(full_sets(texts, extra, size), "sets-extra"))
    links = kept.put(crossing_links(left, signed, sets, percent, least), "links-across")
    if links.limit(1).count():
        found = kept.put(components(kept, wanted.select("node"), all_links.union(links), "turn-across"), "found-across")
    of_sets = groups.select("set_key", "id", "node").join(found, "node", "left").select("set_key", "id", F.coalesce("component", "node").alias("part"))
    least_id = of_sets.groupBy("part").agg(F.min("id").alias("component"))
    final = kept.put(of_sets.join(least_id, "part").select("set_key", "component"), "final")
    kept.drop_all_but("sigs", "final")
    # copies of one set may be many: their rows are dealt over salts
    salts = 64
    salted = sigs.select("id", "n_shingles", "set_key", "text_key", F.pmod(F.xxhash64("id"), F.lit(salts)).cast("int").alias("salt"))
    present = salted.filter("set_key is not null").groupBy("set_key", "salt").agg(F.count(F.lit(1)).alias("n"))
    answers = present.join(final, "set_key").select("set_key", "salt", "component")
    out = salted.join(answers, ["set_key", "salt"], "left")
    component: Column = F.when(F.col("id").isNotNull(), F.coalesce("component", "id"))
    return out.select(F.col("id").alias(id_col), "n_shingles", component.alias("component_id"), F.col("id").eqNullSafe(component).alias("kept"), "text_key")
