"""A fitted model: prediction, similar entities, recommendation, mining, storage."""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tensormill.functions.vec import cosine, cp_value, dot, euclidean, hadamard, norm
from tensormill.operators.algebra import BROADCAST_BYTES, predicted

METRICS = {"cosine": cosine, "dot": dot, "euclidean": lambda a, b: -euclidean(a, b)}


def similar_rows(factor: DataFrame, idx: int, k: int, metric: str = "cosine") -> DataFrame:
    """(idx, score, rank): a filter for one row, which is broadcast, then a top-k that needs no full sort.

    Scores are rounded to nine digits, so that ties are ties and go by index.
    """
    query = factor.filter(F.col("idx") == idx).select(F.col("vec").alias("q"))
    scored = factor.filter(F.col("idx") != idx).crossJoin(F.broadcast(query)).select("idx", F.round(METRICS[metric](F.col("vec"), F.col("q")), 9).alias("score"))
    top = scored.filter(F.col("score").isNotNull()).orderBy(F.desc("score"), "idx").limit(k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("score"), "idx")))


def similar_each(factor: DataFrame, asked: DataFrame, k: int, metric: str = "cosine") -> DataFrame:
    """(query, idx, score, rank): the nearest rows of each row of ``asked`` (idx, vec), which is the stated query set.

    Queries go to every task in blocks of checked size; a task keeps its best k of each query before anything is shuffled. Rows with equal vectors
    have equal scores and go by index, so the first k + 1 of them are looked at, and equal queries are asked once; one more place leaves out the query's own row.
    """
    rows, best = first_of_equal(factor, k + 1), None
    different = asked.groupBy("vec").agg(F.min("idx").alias("idx")).select("idx", "vec")
    if metric == "cosine":  # rows and queries without a norm have no score
        rows, different = rows.filter(norm("vec") > 0), different.filter(norm("vec") > 0)
    for block in blocks_of_queries(different):
        if metric == "cosine":
            scored = cosine_candidates(rows, block, k + 1)
        else:
            scored = rows.crossJoin(F.broadcast(block.select(F.col("idx").alias("asked"), F.col("vec").alias("q")))).select("asked", "idx", METRICS[metric](F.col("vec"), F.col("q")).alias("score"))
        scored = scored.withColumn("score", F.round("score", 9))
        best = scored if best is None else best.union(scored)
    place = lambda by: F.row_number().over(Window.partitionBy(by).orderBy(F.desc("score"), "idx"))
    top = best.filter(F.col("score").isNotNull()).withColumn("rank", place("asked")).filter(F.col("rank") <= k + 1).drop("rank")
    named = different.select(F.col("idx").alias("asked"), "vec")
    own = asked.select(F.col("idx").alias("query"), "vec").join(named, "vec").select("query", "asked").join(top, "asked").filter("idx != query").select("query", "idx", "score")
    return own.withColumn("rank", place("query")).filter(F.col("rank") <= k)


#: Scores that matrix products and sums from the left may take for equal when rounded to nine digits, with room to spare.
NEAR = 4e-9


def cosine_candidates(rows: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(asked, idx, score): of each task's rows those that can be among the best k of a query, when scores are rounded to nine digits and ties go by index.

    A matrix product finds them; their scores are summed from the left, as ``cosine`` does, so the numbers are the same bit for bit.
    """
    found = queries.toArrow()  # below the bound of a broadcast
    shared = rows.sparkSession.sparkContext.broadcast(dict(by_width(found.column("idx").to_numpy(), found.column("vec").combine_chunks())))
    kind = rows.schema["idx"].dataType.simpleString()

    def run(batches):
        best = {w: Nearest(*asked, k) for w, asked in shared.value.items()}
        for batch in batches:
            for w, (idx, vec) in by_width(batch.column("idx").to_numpy(), batch.column("vec")):
                for at in range(0, len(idx) if w in best else 0, Nearest.ROWS):
                    best[w].add(idx[at : at + Nearest.ROWS], vec[at : at + Nearest.ROWS])
        for b in best.values():
            asked, idx, score = b.left()
            for at in range(0, len(idx), 1 << 16):
                part = slice(at, at + (1 << 16))
                yield pa.RecordBatch.from_arrays([pa.array(asked[part]), pa.array(idx[part]), pa.array(score[part])], ["asked", "idx", "score"])

    return rows.mapInArrow(run, f"asked {kind}, idx {kind}, score double")


def by_width(idx: np.ndarray, vectors: pa.ListArray):
    """(width, (idx, matrix)) of vectors of each width."""
    length, flat = vectors.value_lengths().to_numpy(), vectors.flatten().to_numpy()
    starts = np.cumsum(length) - length
    for w in np.unique(length).tolist():
        here = np.flatnonzero(length == w)
        yield w, (idx[here], flat[starts[here][:, None] + np.arange(w)])


class Nearest:
    """The rows seen so far that can be among the best k of each query by cosine."""

    ROWS, QUERIES, HELD = 1 << 11, 1 << 10, 1 << 20

    def __init__(self, numbers: np.ndarray, queries: np.ndarray, k: int):
        self.numbers, self.queries, self.k = numbers, queries, k
        self.norms = left_norms(queries)
        self.plain = (self.norms > 1e-100) & (self.norms < 1e100)  # not for others: products may overflow, or hold what is no number
        with np.errstate(all="ignore"):
            self.units = np.where(self.plain[:, None], queries / self.norms[:, None], 0.0)
        self.least = np.full(len(queries), -np.inf)
        self.held, self.since = [], 0

    def add(self, idx: np.ndarray, rows: np.ndarray) -> None:
        norms = left_norms(rows)
        plain = (norms > 1e-100) & (norms < 1e100)
        with np.errstate(all="ignore"):
            units = np.where(plain[:, None], rows / norms[:, None], 0.0)
        for at in range(0, len(self.queries), self.QUERIES):
            part = slice(at, at + self.QUERIES)
            near = units @ self.units[part].T
            near[~plain] = -np.inf
            if plain.sum() >= self.k:
                self.least[part] = np.maximum(self.least[part], np.partition(near, len(near) - self.k, axis=0)[len(near) - self.k])
            possible = near >= self.least[part] - NEAR
            possible[~plain], possible[:, ~self.plain[part]] = True, True
            r, q = np.nonzero(possible)
            q += at
            for cut in range(0, len(r), self.HELD):
                i, j = r[cut : cut + self.HELD], q[cut : cut + self.HELD]
                with np.errstate(all="ignore"):
                    score = left_dots(rows, self.queries, i, j) / (norms[i] * self.norms[j])
                self.held.append((j, idx[i], score))
                self.since += len(i)
                if self.since > self.HELD:
                    self.prune()

    def prune(self) -> None:
        """Of each query the first k by rounded score and index stay, and of scores that may be rounded either way the first k of each."""
        j, idx, score = (np.concatenate(x) for x in zip(*self.held, strict=True))
        with np.errstate(all="ignore"):
            scaled = score * 1e9
            odd = ~(np.abs(scaled - np.floor(scaled) - 0.5) > 1e-3)
            key = np.where(odd, score, np.floor(scaled + 0.5) * 1e-9)
        sure = first_of(np.flatnonzero(~odd), (j,), (j, -key, idx), self.k)
        unsure = first_of(np.flatnonzero(odd), (j, key), (j, key, idx), self.k)
        keep = np.concatenate([sure, unsure])
        self.held, self.since = [(j[keep], idx[keep], score[keep])], 0

    def left(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        if not self.held:
            return self.numbers[:0], self.numbers[:0], np.zeros(0)
        self.prune()
        j, idx, score = self.held[0]
        return self.numbers[j], idx, score


def first_of(at: np.ndarray, groups: tuple, order: tuple, k: int) -> np.ndarray:
    """Of places ``at`` the first k of each group in an order that begins with it."""
    at = at[np.lexsort([x[at] for x in reversed(order)])]
    if not len(at):
        return at
    new = np.r_[True, np.logical_or.reduce([g[at][1:] != g[at][:-1] for g in groups])]
    begins = np.flatnonzero(new)
    return at[np.arange(len(at)) - np.repeat(begins, np.diff(np.r_[begins, len(at)])) < k]


def left_dots(a: np.ndarray, b: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Dot products of rows i of a and j of b, summed from the left."""
    out = np.zeros(len(i))
    for c in range(a.shape[1]):
        out += a[i, c] * b[j, c]
    return out


def left_norms(rows: np.ndarray) -> np.ndarray:
    at = np.arange(len(rows))
    with np.errstate(all="ignore"):
        return np.sqrt(left_dots(rows, rows, at, at))


def first_of_equal(factor: DataFrame, k: int) -> DataFrame:
    """Of rows with equal vectors the k with the smallest indices: no other can be among the best k of any query whose ties go by index."""
    place = F.row_number().over(Window.partitionBy("vec").orderBy("idx"))
    return factor.select("idx", "vec", place.alias("place")).filter(F.col("place") <= k).select("idx", "vec")


def blocks_of_queries(asked: DataFrame, vec: str = "vec") -> list[DataFrame]:
    """The queries (idx and a vector) cut by a hash into parts that are each below the bound of a broadcast."""
    n, width = asked.agg(F.count(F.lit(1)), F.max(F.size(vec))).first()
    parts = max(1, -(-n * (8 * (width or 0) + 64) // BROADCAST_BYTES))
    if parts == 1:
        return [asked]
    return [asked.filter(F.pmod(F.xxhash64("idx"), F.lit(parts)) == p) for p in range(parts)]


def recommend_rows(factors: dict[int, DataFrame], given: dict[int, int], wild: int, k: int, seen: DataFrame | None = None) -> DataFrame:
    """(idx, score, rank) of the best rows of the wildcard mode for given rows of all others; cells in ``seen`` are left out."""
    weights = None
    for m, idx in given.items():
        row = factors[m].filter(F.col("idx") == idx).select(F.col("vec").alias(f"w{m}"))
        weights = row if weights is None else weights.crossJoin(row)
    weight = hadamard(*(F.col(f"w{m}") for m in given))
    candidates = factors[wild]
    if seen is not None:
        for m, idx in given.items():
            seen = seen.filter(F.col(f"i{m}") == idx)
        candidates = candidates.join(seen.select(F.col(f"i{wild}").alias("idx")).distinct(), "idx", "left_anti")
    scored = candidates.crossJoin(F.broadcast(weights)).select("idx", dot(F.col("vec"), weight).alias("score"))
    top = scored.orderBy(F.desc("score"), "idx").limit(k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("score"), "idx")))


def recommend_all(patterns: DataFrame, factors: dict[int, DataFrame], wild: int, k: int) -> DataFrame:
    """(pattern, idx, score, rank): for each row of given indices the best rows of the wildcard mode; patterns are the stated query set.

    A task keeps its best k of each pattern before anything is shuffled; weights beyond the bound of a broadcast go in blocks.
    """
    joined = patterns
    for m in factors:
        if m != wild:
            joined = joined.join(factors[m].select(F.col("idx").alias(f"i{m}"), F.col("vec").alias(f"w{m}")), f"i{m}")
    queries = joined.select("pattern", hadamard(*(F.col(f"w{m}") for m in factors if m != wild)).alias("w"))
    # patterns of equal weights have equal lists, and of equal rows the first k count
    different = queries.groupBy("w").agg(F.min("pattern").alias("idx"))
    rows, scored = first_of_equal(factors[wild], k), None
    for block in blocks_of_queries(different, "w"):
        part = rows.crossJoin(F.broadcast(block.select("w"))).select("w", "idx", dot(F.col("vec"), F.col("w")).alias("score"))
        scored = part if scored is None else scored.union(part)
    ranked = scored.withColumn("rank", F.row_number().over(Window.partitionBy("w").orderBy(F.desc("score"), "idx"))).filter(F.col("rank") <= k)
    return queries.join(ranked, "w").select("pattern", "idx", "score", "rank")


def anomalies(residual: DataFrame, by: list[str], k: int) -> DataFrame:
    """The cells whose residual is farthest from its group's mean in standard deviations."""
    group = residual.groupBy(*by).agg(F.avg("e").alias("m"), F.stddev_pop("e").alias("s"))
    z = residual.join(group, by).withColumn("z", F.when(F.col("s") > 0, (F.col("e") - F.col("m")) / F.col("s")))
    return z.filter(F.col("z").isNotNull()).orderBy(F.desc(F.abs("z")), *[c for c in residual.columns if c[0] == "i"]).limit(k)


def drift(factor: DataFrame) -> DataFrame:
    """(idx, moved): distance of each row of an ordered mode to the one before."""
    w = Window.orderBy("idx")  # a time mode: as many rows as there are periods
    return factor.select("idx", F.lag("vec").over(w).alias("u"), "vec").filter("u is not null").select("idx", euclidean(F.col("u"), F.col("vec")).alias("moved"))


def top_components(factor: DataFrame, component: int, n: int) -> DataFrame:
    return factor.select("idx", F.get("vec", F.lit(component)).alias("weight")).orderBy(F.desc("weight"), "idx").limit(n)


#: Bytes of a factor that may come to the driver.
DRIVER_BYTES = 256 << 20


ROWS = "idx int, vec array<double>"


def vectors_of(rows: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1, dtype=np.int32) * rows.shape[1]), pa.array(np.ascontiguousarray(rows, float).ravel()))


def spread_rows(spark: SparkSession, array: np.ndarray) -> DataFrame:
    """The rows of an array as a frame that is made by the tasks; the driver's JVM holds no rows."""
    shared = spark.sparkContext.broadcast(array)

    def run(batches):
        for batch in batches:
            idx = batch.column(0).to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(idx.astype(np.int32)), vectors_of(shared.value[idx])], ["idx", "vec"])

    return spark.range(len(array)).mapInArrow(run, ROWS)


class CPModel:
    """Factors as arrays of the driver, or as frames (idx, vec) of any size; all calls but ``arrays`` work on frames."""

    def __init__(self, spark: SparkSession, factors: list[np.ndarray] | list[DataFrame], dictionaries: list[DataFrame], trace=None, mean: float = 0.0):
        self.spark, self.given, self.dictionaries, self.trace, self.mean = spark, list(factors), dictionaries, trace, mean

    @property
    def arrays(self) -> list[np.ndarray]:
        self.given = [f if isinstance(f, np.ndarray) else collected_factor(f) for f in self.given]
        return self.given

    @property
    def order(self) -> int:
        return len(self.given)

    @property
    def rank(self) -> int:
        first = self.given[0]
        return first.shape[1] if isinstance(first, np.ndarray) else first.select(F.size("vec")).first()[0]

    def factor(self, mode: int) -> DataFrame:
        given = self.given[mode]
        if not isinstance(given, np.ndarray):
            return given
        return self.spark.createDataFrame(pa.table({"idx": np.arange(len(given), dtype=np.int32), "vec": vectors_of(given)}), ROWS)

    def factors(self) -> dict[int, DataFrame]:
        return {m: self.factor(m) for m in range(self.order)}

    def predict(self, cells: DataFrame, cold: str = "drop") -> DataFrame:
        """Adds y_hat; a cell with an index the model lacks is dropped, null or the mean (``cold``)."""
        if cold == "drop":
            return predicted(cells, self.factors()).withColumn("y_hat", F.col("y_hat") + self.mean)
        for m in range(self.order):
            cells = cells.join(self.factor(m).select(F.col("idx").alias(f"i{m}"), F.col("vec").alias(f"v{m}")), f"i{m}", "left")
        vectors = [F.col(f"v{m}") for m in range(self.order)]
        value: Column = cp_value(*vectors) + self.mean
        if cold == "mean":
            value = F.coalesce(value, F.lit(self.mean))
        return cells.withColumn("y_hat", value).drop(*(f"v{m}" for m in range(self.order)))

    def index(self, mode: int, key) -> int:
        row = self.dictionaries[mode].filter(F.col("key") == key).select("idx").first()
        if row is None:
            raise KeyError(key)
        return row.idx

    def named(self, found: DataFrame, mode: int) -> DataFrame:
        return found.join(self.dictionaries[mode], "idx").select("key", "score", "rank").orderBy("rank")

    def similar(self, key, mode: int, k: int = 5, metric: str = "cosine") -> DataFrame:
        return self.named(similar_rows(self.factor(mode), self.index(mode, key), k, metric), mode)

    def recommend(self, pattern: tuple, k: int = 10, seen: DataFrame | None = None) -> DataFrame:
        """``pattern`` names a key for each mode and "*" for the one that is asked for."""
        wild = pattern.index("*")
        given = {m: self.index(m, key) for m, key in enumerate(pattern) if m != wild}
        return self.named(recommend_rows(self.factors(), given, wild, k, seen), wild)

    def fold_in(self, mode: int, rows: DataFrame, ridge: float = 0.01) -> DataFrame:
        """(idx, vec) of rows the model does not know, from their cells with all other factors fixed."""
        from tensormill.operators.baselines import solve_rows

        return solve_rows(rows, {m: f for m, f in self.factors().items() if m != mode}, mode, self.rank, ridge)

    def save(self, path: str) -> None:
        frames = [self.factor(m).select(F.lit(m).alias("mode"), "idx", "vec") for m in range(self.order)]
        out = frames[0]
        for f in frames[1:]:
            out = out.union(f)
        out.write.mode("overwrite").partitionBy("mode").parquet(f"{path}/factors")
        for m, d in enumerate(self.dictionaries):
            d.write.mode("overwrite").parquet(f"{path}/dictionary{m}")
        info = {"rank": self.rank, "modes": self.order, "dictionaries": len(self.dictionaries), "mean": self.mean}
        self.spark.createDataFrame([(json.dumps(info),)], "value string").write.mode("overwrite").text(f"{path}/info")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> CPModel:
        info = json.loads(spark.read.text(f"{path}/info").first().value)
        rows = spark.read.parquet(f"{path}/factors")
        frames = [rows.filter(F.col("mode") == m).select("idx", "vec") for m in range(info["modes"])]
        return cls(spark, frames, [spark.read.parquet(f"{path}/dictionary{m}") for m in range(info["dictionaries"])], None, info["mean"])


def collected_factor(frame: DataFrame) -> np.ndarray:
    """A factor on the driver, row after row; checked against the bound."""
    n, width = frame.agg(F.count(F.lit(1)), F.max(F.size("vec"))).first()
    if 8 * n * (width or 0) > DRIVER_BYTES:
        raise ValueError("the factor exceeds the bound of the driver: use its frame")
    rows = frame.toPandas()
    out = np.zeros((n, width or 0))
    if n:
        out[rows["idx"]] = np.array(rows["vec"].tolist())
    return out
