"""Reading tables, shared intermediate results, Arrow batch helpers and connected components."""

from __future__ import annotations

import ctypes
import functools
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: What ``split()`` of bytes cuts at: blank, tab, line feed, vertical tab, form feed and carriage return.
WHITE = b" \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@functools.cache
def local_folder() -> str:
    return "file://" + tempfile.mkdtemp(prefix="tensormill-")


def shared_dir(spark: SparkSession) -> str:
    """A new path in the folder that driver and executors share (``spark.checkpoint.dir``).

    A folder of this machine is used only where the session names none and the executors run here too, as in tests.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = local_folder()
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def drop_path(spark: SparkSession, path: str) -> None:
    jvm_path = spark._jvm.org.apache.hadoop.fs.Path(path)
    jvm_path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jvm_path, True)


@functools.cache
def trim_heap() -> Callable[[int], int]:
    """What gives free memory back to the system; nothing where the C library has no such call."""
    try:
        return ctypes.CDLL(None).malloc_trim
    except (OSError, AttributeError):
        return lambda _: 0


Worker = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]


def lean(run: Worker) -> Worker:
    """A worker function that gives back what it held when it ends: Spark's Python workers live on and go from task to task."""

    @functools.wraps(run)
    def out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            del batches
            gc.collect()
            pa.default_memory_pool().release_unused()
            trim_heap()(0)

    return out


class Recent(dict):
    """A table of what was computed lately, in two generations of at most ``most`` bytes together; ``of`` computes a missing value.

    ``weight`` is about what an entry takes besides its key. What it drops is computed again when it is asked for, so results do not depend on it.
    """

    def __init__(self, of: Callable, most: int = 24 << 20, weight: int = 140):
        super().__init__()
        self.of, self.half, self.weight = of, most // 2, weight
        self.older: dict = {}
        self.held = 0

    def __missing__(self, key):
        out = self.older.get(key)
        if out is None:
            out = self.of(key)
        self.put(key, out)
        return out

    def put(self, key, value) -> None:
        self[key] = value
        self.held += self.weight + len(key)

    def turn(self) -> None:
        """Begins a new generation when the present one is full; to be called between texts."""
        if self.held > self.half:
            self.older = dict(self)
            self.clear()
            self.held = 0


class Kept:
    """Intermediate results as Parquet in the shared folder: they survive the loss of any executor and cut the lineage."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, {}

    def put(self, df: DataFrame, name: str) -> DataFrame:
        path = shared_dir(self.spark)
        df.write.parquet(path)
        self.paths[name] = path
        return self.spark.read.schema(df.schema).parquet(path)

    def drop_all_but(self, *names: str) -> None:
        self.drop(*(x for x in list(self.paths) if x not in names))

    def drop(self, *names: str) -> None:
        for name in names:
            drop_path(self.spark, self.paths.pop(name))
        # shuffle files go when the driver's JVM sees that their frames are gone
        self.spark._jvm.System.gc()


def byte_size(df: DataFrame) -> int:
    """Catalyst's estimate of a frame's size; for a written table it comes from the files."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def slices(batch: pa.RecordBatch, column: int, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts a batch so that each part has about ``most`` bytes in the column of that number (one row at least)."""
    sizes = pc.binary_length(batch.column(column)).fill_null(0).to_pylist()
    start = total = 0
    for i, size in enumerate(sizes):
        if i > start and total + size > most:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += size
    if start < len(sizes):
        yield batch.slice(start)


#: Written bytes of edges that one task joins, some two million edges at most; more go in rounds over all tasks.
TASK_EDGES = 16 << 20


def joined_labels(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, smallest node of its component) of all ends of edges: labels hook to the smallest neighbour and jump until nothing moves."""
    nodes, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = ends[: len(a)], ends[len(a) :]
    label = np.arange(len(nodes))
    while len(u):
        low, high = np.minimum(label[u], label[v]), np.maximum(label[u], label[v])
        apart = low != high
        u, v = u[apart], v[apart]
        np.minimum.at(label, high[apart], low[apart])
        while not np.array_equal(up := label[label], label):
            label = up
    return nodes, nodes[label]


@lean
def labels_of_edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [(x.column(0).to_numpy(), x.column(1).to_numpy()) for x in batches]
    if held:
        found = joined_labels(*(np.concatenate(x) for x in zip(*held, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["node", "component"])


def components(kept: Kept, nodes: DataFrame, edges: DataFrame, name: str) -> DataFrame:
    """(node, component) with the smallest node of each connected component.

    Few edges are joined in one task. Many take rounds of hooking to the smallest neighbouring label and pointer jumping; each round is
    written to the shared folder. A node of high degree is reduced by map-side minima, never gathered.
    """
    if byte_size(edges) <= TASK_EDGES:
        labels = kept.put(edges.select("a", "b").repartition(1).mapInArrow(labels_of_edges, "node long, component long"), f"{name}-0")
        return nodes.join(labels, "node", "left").select("node", F.coalesce("component", "node").alias("component"))
    both = kept.put(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), f"{name}-edges")
    labels = kept.put(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("component")), f"{name}-0")
    turn = 0
    while True:
        near = (
            both.join(labels, both.b == labels.node)
            .groupBy("a").agg(F.min("component").alias("near"))
        )
        hooked = labels.join(near, labels.node == near.a).select("node", F.least("component", "near").alias("component"), F.col("component").alias("old"))
        # the label's own label: jumps over chains
        up = labels.select(F.col("node").alias("p"), F.col("component").alias("up"))
        jumped = hooked.join(up, hooked.component == up.p, "left").select("node", F.least("component", F.coalesce("up", "component")).alias("component"), "old")
        turn += 1
        new = kept.put(jumped, f"{name}-{turn}")
        moved = new.filter("component != old").limit(1).count()
        kept.drop(f"{name}-{turn - 1}")
        labels = new.select("node", "component")
        if not moved:
            break
    out = nodes.join(labels, "node", "left").select("node", F.coalesce("component", "node").alias("component"))
    kept.drop(f"{name}-edges")
    return out
