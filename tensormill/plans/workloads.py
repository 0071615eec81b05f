"""Tensors of the workloads, planted measures and the comparison runs."""

from __future__ import annotations

import time
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tensormill.operators import baselines, layout
from tensormill.operators.algebra import BROADCAST_BYTES, as_matrix, gram_product, init_factor, rmse
from tensormill.operators.build import Tensor, bucket_time, from_table, with_obs_id, words
from tensormill.operators.fit import CopyStore, FitConfig, fit, stored_bytes
from tensormill.operators.kernel import non_negative
from tensormill.operators.model import spread_rows, top_components
from tensormill.sources.shared import checkpoint_dir, keeper  # noqa: F401  (used through this module)
from tensormill.sources.tables import hashed_coordinates, read_table

PLANTED_RANK = 3


def sales(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "orders").join(read_table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))



def rating() -> Column:
    return F.ceil(F.col("l_quantity") / 10).cast("double")


def purchases(spark: SparkSession, d: str, unit: str = "month") -> Tensor:
    return from_table(sales(spark, d), [F.col("o_custkey"), F.col("l_partkey"), bucket_time(F.col("o_orderdate"), unit)], rating())


def brand(spark: SparkSession, d: str) -> Tensor:
    with_part = sales(spark, d).join(read_table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return from_table(with_part, [F.col("o_custkey"), F.col("l_partkey"), F.col("p_brand")], rating())


def order4(spark: SparkSession, d: str) -> Tensor:
    return from_table(sales(spark, d), [F.col("o_custkey"), F.col("l_partkey"), F.col("l_suppkey"), bucket_time(F.col("o_orderdate"))], rating())


def order5(spark: SparkSession, d: str) -> Tensor:
    return from_table(sales(spark, d), [F.col("o_custkey"), F.col("l_partkey"), F.col("l_suppkey"), bucket_time(F.col("l_shipdate")), F.col("o_orderpriority")], rating())


def events(spark: SparkSession, d: str) -> Tensor:
    return from_table(read_table(spark, d, "events"), [F.col("user_id"), F.col("event_type"), bucket_time(F.col("ts"), "hour")], F.col("value"))


def trade(spark: SparkSession, d: str) -> Tensor:
    both = sales(spark, d).join(read_table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(read_table(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return from_table(both, [F.col("c_nationkey"), F.col("s_nationkey"), bucket_time(F.col("o_orderdate"))])


def stage_cells(spark: SparkSession, d: str, order: int = 3) -> Tensor:
    """All line items on small modes: line number, priority, year of order, and for order 4 the return flag."""
    modes = [F.col("l_linenumber"), F.col("o_orderpriority"), bucket_time(F.col("o_orderdate"), "year"), F.col("l_returnflag")]
    return from_table(sales(spark, d), modes[:order], F.col("l_quantity") / 10)


def stage_rows(spark: SparkSession, d: str) -> DataFrame:
    """The line items on the modes of ``stage_cells``, a row each."""
    modes = [F.col("l_linenumber"), F.col("o_orderpriority"), bucket_time(F.col("o_orderdate"), "year")]
    return from_table(sales(spark, d), modes, F.col("l_quantity") / 10, "keep").cells


def places(spark: SparkSession, d: str) -> Tensor:
    """Customer, part, the customer's nation and month: purchases with the place."""
    both = sales(spark, d).join(read_table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return from_table(both, [F.col("o_custkey"), F.col("l_partkey"), F.col("c_nationkey"), bucket_time(F.col("o_orderdate"))], rating())


def social(spark: SparkSession, d: str) -> Tensor:
    """Customers who bought a part one after the other in a month: each buyer meets the one before, so pairs are no more than buyers."""
    each = sales(spark, d).select(F.col("o_custkey").alias("v"), "l_partkey", bucket_time(F.col("o_orderdate")).alias("month")).distinct()
    before = F.lag("v").over(Window.partitionBy("l_partkey", "month").orderBy("v"))
    pairs = each.withColumn("u", before).filter("u is not null")
    return from_table(pairs, [F.col("u"), F.col("v"), F.col("month")])


def doc_words(spark: SparkSession, d: str) -> Tensor:
    """Source, document, word; the measure is the quality label as a rating of 1 or 5, stop words are left out."""
    stars = read_table(spark, d, "labels").groupBy("doc_id").agg((1 + 4 * F.avg("quality")).alias("stars"))
    labelled = read_table(spark, d, "documents").join(stars, "doc_id")
    return from_table(words(labelled, ["source", "doc_id", "stars"], "text"), [F.col("source"), F.col("doc_id"), F.col("word")], F.col("stars"))


def conv_words(spark: SparkSession, d: str) -> Tensor:
    """Conversation, role, word; the measure counts the word, stop words are left out."""
    return from_table(words(read_table(spark, d, "conversations"), ["conv_id", "role"], "text"), [F.col("conv_id"), F.col("role"), F.col("word")])


def planted_value(order: int, rank: int = PLANTED_RANK) -> Column:
    """A low-rank measure on real coordinates, by the integer hash."""
    entry = lambda m, r: F.lit(0.5) + F.pmod(F.col(f"i{m}").cast("long") * 7919 + F.lit(r * 104729 + m * 1299709), F.lit(101)) / F.lit(101.0)
    return reduce(lambda a, b: a + b, (reduce(lambda a, b: a * b, (entry(m, r) for m in range(order))) for r in range(rank)))


def planted(tensor: Tensor, rank: int = PLANTED_RANK, sigma: float = 0.0, seed: int = 5) -> Tensor:
    value = planted_value(tensor.order, rank) + (F.randn(seed) * sigma if sigma else F.lit(0.0))
    return Tensor(tensor.cells.select(*tensor.modes, value.alias("y")), tensor.dictionaries)


def numbered(spark: SparkSession, tensor: Tensor) -> Tensor:
    """The cells with their numbers, in shared storage: what reads them again does not go back to the tables."""
    keep = keeper(spark)
    cells = keep(tensor.cells)
    return Tensor(keep(with_obs_id(cells, cells.count())), tensor.dictionaries)


def scaled_cells(spark: SparkSession, shape: list[int], rows: int, factor: int = 1, rank: int = PLANTED_RANK) -> Tensor:
    """Rows and mode sizes times a factor, a planted measure; cells by an integer hash."""
    return planted(Tensor(hashed_coordinates(spark, [n * factor for n in shape], rows * factor)), rank)


def zipf_parts(tensor: Tensor, mode: int = 1, power: float = 3.0) -> Tensor:
    """Resamples a mode by an integer hash of the cell, so that low indices are frequent."""
    size = tensor.sizes()[mode]
    number = reduce(lambda a, b: a * 31 + b, (F.col(m).cast("long") for m in tensor.modes))
    share = F.pmod(number * 7919 + 13, F.lit(10_007)) / 10_007.0
    return Tensor(tensor.cells.withColumn(f"i{mode}", F.floor(F.pow(share, power) * size).cast("int")), tensor.dictionaries)


def rivals(spark: SparkSession, cells: DataFrame, sizes: list[int], rank: int, keep, step: float, reg: float, ridge: float) -> dict:
    """name -> (a round of the method from factors to factors, barriers of a round)."""
    order = len(sizes)
    placed = keep(layout.strata(cells, sizes, 2))

    def strata(factors: dict) -> dict:
        arrays = [as_array(factors[m], sizes[m], rank) for m in range(order)]
        found, _ = baselines.stratified_sgd(spark, placed, arrays, 2, step, reg)
        return {m: keep(spread_rows(spark, found[m])) for m in range(order)}

    def gradient(factors: dict) -> dict:
        for m in range(order):
            factors = {**factors, m: keep(baselines.gd_full_step(cells, factors, m, rank, 0.2 / max(1.0, gram_trace(factors, m, rank)), reg))}
        return factors

    def server(factors: dict) -> dict:
        """Each batch of a round is a commit; the next one reads what was there before it."""
        return baselines.param_server_round(cells, factors, rank, step / 20, reg, 2, 1, keep, counted=False)[0]

    def mapreduce(factors: dict) -> dict:
        for m in range(order):
            product, _ = baselines.als_mapreduce(cells, factors, m, rank, keep)
            factors = {**factors, m: keep(baselines.times_inverse(product, factors, m, rank))}
        return factors

    def subsets(factors: dict) -> dict:
        for columns in ([c for c in range(rank) if c % 2 == 0], [c for c in range(rank) if c % 2]):
            for m in range(order):
                factors = {**factors, m: keep(baselines.als_subset_step(cells, factors, m, rank, columns, ridge))}
        return factors

    return {
        "als_mapreduce": (mapreduce, order * rank * order),
        "column_descent": (lambda f: baselines.column_descent(cells, f, rank, ridge, 1, keep), order * rank),
        "als_subset": (subsets, 2 * order),
        "als_observed": (lambda f: baselines.als_observed(cells, f, rank, ridge, 1, keep), order),
        "als_full_spmv": (lambda f: baselines.als_full(cells, f, rank, 1, keep, spmv=True), order),
        "gd_full": (gradient, order),
        "strata": (strata, 2 ** (order - 1)),
        "param_server": (server, 2),
    }


def gram_trace(factors: dict, mode: int, rank: int) -> float:
    return float(np.trace(as_matrix(gram_product([f for k, f in factors.items() if k != mode], rank), rank)))


def as_array(factor: DataFrame, size: int, rank: int) -> np.ndarray:
    """A factor on the driver, for methods that hold it there; checked against the bound of a broadcast."""
    if 8 * size * rank > BROADCAST_BYTES:
        raise ValueError("the factor exceeds the bound of a broadcast")
    out = np.zeros((size, rank))
    for batch in factor.select("idx", "vec").toArrow().to_batches():  # no object for each row
        out[batch.column("idx").to_numpy()] = batch.column("vec").flatten().to_numpy().reshape(-1, rank)
    return out


def compare_methods(spark: SparkSession, tensor: Tensor, rank: int = 3, rounds: int = 30, tol: float = 1e-4, slots: int = 2, seconds: float = 12.0, names: list[str] | None = None) -> DataFrame:
    """(method, turn, seconds, rmse, barriers, converged): the error over time of the rotation fit and of all rivals on the same cells.

    Each runs until its error falls by less than ``tol``, but for ``rounds`` rounds and ``seconds`` seconds at most; ``converged`` tells.
    """
    keep = keeper(spark)
    own = numbered(spark, tensor)
    cells = own.cells
    sizes = own.sizes()
    start = {m: keep(init_factor(spark, n, rank, m)) for m, n in enumerate(sizes)}
    rows = []
    cfg = FitConfig(rank=rank, slots=slots, max_stages=rounds * (len(sizes) - 1), tol=tol, first_cycle="one_sweep", fraction=1.0, seconds=seconds)
    if names is None or "rotation" in names:
        trace = fit(spark, own, cfg).trace.rows
        ends = np.cumsum([r["seconds"] for r in trace])
        per = len(sizes) - 1
        done = len(trace) >= 2 * per and abs(trace[-1]["rmse"] - trace[-1 - per]["rmse"]) < tol
        rows += [("rotation", t, float(e), r["rmse"], t + 1, done and t == len(trace) - 1) for t, (r, e) in enumerate(zip(trace, ends, strict=True))]
    for name, (turn, barriers) in rivals(spark, cells, sizes, rank, keep, 0.03, 0.001, 0.01).items():
        if names is not None and name not in names:
            continue
        factors, spent, before, t = start, 0.0, None, 0
        while t < rounds and spent < seconds:
            began = time.monotonic()
            factors = turn(factors)
            spent += time.monotonic() - began
            now = rmse(cells, factors, rank).first().rmse
            done = before is not None and abs(before - now) < tol
            rows.append((name, t, spent, float(now), (t + 1) * barriers, done))
            before, t = now, t + 1
            if done:
                break
    for name, frame in (("constant", baselines.constant_rmse(cells, 3.0)), ("mean", baselines.mean_rmse(cells)), ("bias", baselines.bias_rmse(cells, own.modes))):
        began = time.monotonic()
        value = frame.first().rmse
        rows.append((name, 0, time.monotonic() - began, float(value), 1, True))
    return spark.createDataFrame(pd.DataFrame(rows, columns=["method", "turn", "seconds", "rmse", "barriers", "converged"]))


def early_stop_sweep(spark: SparkSession, tensor: Tensor, shares: list[float], rank: int = 3, stages: int = 6, slots: int = 2, budget: str = "updates") -> DataFrame:
    """(fraction, seconds, updates, rmse, speedup): total time at fraction 1 over total time at each fraction."""
    rows, tensor = [], numbered(spark, tensor)
    for c in shares:
        trace = fit(spark, tensor, FitConfig(rank=rank, slots=slots, max_stages=stages, fraction=c, first_cycle="one_sweep", budget=budget, max_sweeps=3)).trace.rows
        rows.append((c, sum(r["seconds"] for r in trace), sum(r["updates"] for r in trace), trace[-1]["rmse"]))
    whole = max(rows)[1]
    return spark.createDataFrame(pd.DataFrame([(*r, whole / r[1]) for r in rows], columns=["fraction", "seconds", "updates", "rmse", "speedup"]))


def memory_by_order(spark: SparkSession, tensors: dict[int, Tensor], slots: int = 2) -> DataFrame:
    """(tensor_order, mode, copies, bytes, seconds): the most that copies take during a fit, all in memory or loaded ahead."""
    rows = []
    for k, tensor in tensors.items():
        cells = numbered(spark, tensor).cells
        sizes = Tensor(cells).sizes()
        for mode in ("all_memory", "prefetch"):
            store, began, copies, most = CopyStore(cells, 0, sizes, slots, mode), time.monotonic(), 0, 0
            before = stored_bytes(spark)
            for t in range(2 * (k - 1)):
                anchor, following = t % (k - 1) + 1, (t + 1) % (k - 1) + 1
                store.get(anchor).count()
                store.warm(following)
                store.wait()
                copies, most = max(copies, len(store.held)), max(most, stored_bytes(spark) - before)
                store.release(anchor, following)
            store.close()
            rows.append((k, mode, copies, most, time.monotonic() - began))
    return spark.createDataFrame(rows, "tensor_order int, mode string, copies int, bytes long, seconds double")


def data_scaling(spark: SparkSession, steps: list[int], shape: list[int], rows: int, stages: int = 2, slots: int = 4) -> DataFrame:
    """(step, cells, updates, seconds, seconds_per_million): modes and observations grow together."""
    out = []
    for i in steps:
        trace = fit(spark, scaled_cells(spark, shape, rows, i), FitConfig(rank=4, slots=slots, max_stages=stages, first_cycle="one_sweep")).trace.rows
        updates, busy = sum(r["updates"] for r in trace), sum(r["seconds"] for r in trace)
        out.append((i, trace[0]["updates"], updates, busy, 1e6 * busy / updates))
    return spark.createDataFrame(out, "step int, cells long, updates long, seconds double, seconds_per_million double")


def slot_scaling(spark: SparkSession, tensor: Tensor, slots: list[int], stages: int = 2) -> DataFrame:
    """(slots, updates, busy_seconds, longest_seconds, rmse): the same cells on more and more slots; ``longest_seconds`` is the updates' time per slot."""
    out, tensor = [], numbered(spark, tensor)
    for n in slots:
        trace = fit(spark, tensor, FitConfig(rank=4, slots=n, max_stages=stages, first_cycle="one_sweep")).trace.rows
        busy = sum(r["busy_seconds"] for r in trace)
        out.append((n, sum(r["updates"] for r in trace), busy, busy / n, trace[-1]["rmse"]))
    return spark.createDataFrame(out, "slots int, updates long, busy_seconds double, longest_seconds double, rmse double")


def order_scaling(spark: SparkSession, orders: list[int], rows: int, size: int = 100, stages: int = 6) -> DataFrame:
    """(tensor_order, stage, rmse) with the published step and penalty: equal modes, a fixed number of observations."""
    out = []
    for k in orders:
        model = fit(spark, scaled_cells(spark, [size] * k, rows, 1, 2), FitConfig(rank=2, slots=2, max_stages=stages, step=0.0002, reg=0.8, first_cycle="one_sweep", fraction=1.0))
        out += [(k, t, r["rmse"]) for t, r in enumerate(model.trace.rows)]
    return spark.createDataFrame(out, "tensor_order int, stage int, rmse double")


def topics(spark: SparkSession, tensor: Tensor, rank: int = 3, words_each: int = 5) -> DataFrame:
    """(topic, word, weight): the heaviest words of each component of a factorisation without negative entries."""
    model = fit(spark, tensor, FitConfig(rank=rank, slots=2, max_stages=4, first_cycle="one_sweep", fraction=1.0, constraint=non_negative(), step=0.02))
    out = None
    for r in range(rank):
        top = top_components(model.factor(2), r, words_each).join(tensor.dictionaries[2], "idx").select(F.lit(r).alias("topic"), F.col("key").alias("word"), "weight")
        out = top if out is None else out.union(top)
    return out
