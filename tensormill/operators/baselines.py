"""The methods the rotation fit is compared with, each as Spark plans over the same coordinates and factor frames."""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tensormill.functions.vec import cp_value, products, sums_of
from tensormill.operators.rotate import checked
from tensormill.operators.algebra import as_matrix, gram, gram_product, moved, mttkrp, spmv_mttkrp, with_rows
from tensormill.operators.layout import dealt

Factors = dict[int, DataFrame]


def normal_equations(cells: DataFrame, others: Factors, mode: int, rank: int, target: Column = None) -> DataFrame:
    """(idx, n, a, b): the Gram of the observed rows as one array and the right side, by partial sums."""
    z = [p.alias(f"z{r}") for r, p in enumerate(products(rank, *(F.col(f"v{m}") for m in others)))]
    joined = with_rows(cells, others).select(F.col(f"i{mode}").alias("idx"), *z, (F.col("y") if target is None else target).alias("t"))
    return joined.groupBy("idx").agg(F.count(F.lit(1)).alias("n"), *moments(rank))


def moments(rank: int) -> list[Column]:
    """Aggregates a and b: the Gram of z0, z1, ... and their products with t; the Gram is symmetric, so equal sums are written alike and made once."""
    gram = [F.sum(F.col(f"z{min(r, s)}") * F.col(f"z{max(r, s)}")) for r in range(rank) for s in range(rank)]
    return [F.array(*gram).alias("a"), F.array(*(F.sum(F.col(f"z{r}") * F.col("t")) for r in range(rank))).alias("b")]


def solve_rows(cells: DataFrame, others: Factors, mode: int, rank: int, ridge: float, per_observation: bool = False) -> DataFrame:
    """(idx, vec): the ridge solution of each row that has observations, solved in Arrow batches of rows."""
    sums = normal_equations(cells, others, mode, rank)

    def run(frames):
        for f in frames:
            if not len(f):
                continue
            a = np.array(f["a"].tolist(), float).reshape(-1, rank, rank)
            weight = ridge * (f["n"].to_numpy(float) if per_observation else np.ones(len(f)))
            a = a + weight[:, None, None] * np.eye(rank)
            x = np.linalg.solve(a, np.array(f["b"].tolist(), float)[:, :, None])[:, :, 0]
            yield pd.DataFrame({"idx": f["idx"], "vec": x.tolist()})

    return sums.select("idx", "n", "a", "b").mapInPandas(run, "idx int, vec array<double>")


def solve_two(sums: DataFrame, ridge: float) -> DataFrame:
    """Rank 2 in closed form, inside generated code."""
    a = lambda k: F.get("a", F.lit(k))
    p, q, s = a(0) + ridge, a(1), a(3) + ridge
    b0, b1 = F.get("b", F.lit(0)), F.get("b", F.lit(1))
    det = p * s - q * q
    return sums.select("idx", F.array((s * b0 - q * b1) / det, (p * b1 - q * b0) / det).alias("vec"))


def keep_unseen(new: DataFrame, old: DataFrame) -> DataFrame:
    """Rows without observations stay as they were."""
    return new.union(old.join(new.select("idx"), "idx", "left_anti"))


def als_observed(cells: DataFrame, factors: Factors, rank: int, ridge: float, rounds: int, keep) -> Factors:
    for _ in range(rounds):
        for m in sorted(factors):
            factors = {**factors, m: keep(keep_unseen(solve_rows(cells, {k: f for k, f in factors.items() if k != m}, m, rank, ridge), factors[m]))}
    return factors


def als_subset_step(cells: DataFrame, factors: Factors, mode: int, rank: int, columns: list[int], ridge: float) -> DataFrame:
    """New rows of a mode where only these columns are solved for, against what the others leave; one column is column descent."""
    joined = with_rows(cells, factors)
    rest = [r for r in range(rank) if r not in columns]
    product = products(rank, *(F.col(f"v{m}") for m in factors))
    explained = sum((product[r] for r in rest), F.lit(0.0))
    others = products(rank, *(F.col(f"v{m}") for m in factors if m != mode))
    rows = joined.select(F.col(f"i{mode}").alias("idx"), *(others[r].alias(f"z{k}") for k, r in enumerate(columns)), (F.col("y") - explained).alias("t"))
    c = len(columns)
    sums = rows.groupBy("idx").agg(*moments(c))
    if c == 1:
        solved = sums.select("idx", F.array(F.get("b", F.lit(0)) / (F.get("a", F.lit(0)) + ridge)).alias("part"))
    elif c == 2:
        solved = solve_two(sums, ridge).withColumnRenamed("vec", "part")
    else:

        def run(frames):
            for f in frames:
                a = np.array(f["a"].tolist(), float).reshape(-1, c, c) + ridge * np.eye(c)
                x = np.linalg.solve(a, np.array(f["b"].tolist(), float).reshape(-1, c, 1))[:, :, 0]
                yield pd.DataFrame({"idx": f["idx"], "part": x.tolist()})

        solved = sums.mapInPandas(run, "idx int, part array<double>")
    place = {r: k for k, r in enumerate(columns)}
    new = F.array(*(F.get("part", F.lit(place[r])) if r in place else F.get("vec", F.lit(r)) for r in range(rank)))
    return factors[mode].join(solved, "idx", "left").select("idx", F.when(F.col("part").isNotNull(), new).otherwise(F.col("vec")).alias("vec"))


def column_descent(cells: DataFrame, factors: Factors, rank: int, ridge: float, rounds: int, keep) -> Factors:
    for _ in range(rounds):
        for r in range(rank):
            for m in sorted(factors):
                factors = {**factors, m: keep(als_subset_step(cells, factors, m, rank, [r], ridge))}
    return factors


def times_inverse(product: DataFrame, factors: Factors, mode: int, rank: int) -> DataFrame:
    """A sparse product (idx, vec) times the pseudo-inverse of the other modes' Grams; rows without cells are 0."""
    inverse = np.linalg.pinv(as_matrix(gram_product([f for k, f in factors.items() if k != mode], rank), rank))
    rows = [F.array(*(F.lit(float(x)) for x in inverse[:, r])) for r in range(rank)]
    new = product.select("idx", F.array(*(cp_value(F.col("vec"), c, rank=rank) for c in rows)).alias("vec"))
    zero = F.array(*([F.lit(0.0)] * rank))
    return factors[mode].select("idx").join(new, "idx", "left").select("idx", F.coalesce("vec", zero).alias("vec"))


def als_full(cells: DataFrame, factors: Factors, rank: int, rounds: int, keep, spmv: bool = False) -> Factors:
    """All cells, missing ones as 0: the sparse product times the pseudo-inverse of a rank by rank matrix."""
    product = spmv_mttkrp if spmv else mttkrp
    for _ in range(rounds):
        for m in sorted(factors):
            factors = {**factors, m: keep(times_inverse(product(cells, factors, m, rank), factors, m, rank))}
    return factors


def gd_full_step(cells: DataFrame, factors: Factors, mode: int, rank: int, step: float, reg: float) -> DataFrame:
    """A batch step on all cells: A (product of Grams) - sparse product + reg A."""
    grams = as_matrix(gram_product([f for k, f in factors.items() if k != mode], rank), rank)
    columns = [F.array(*(F.lit(float(x)) for x in grams[:, r])) for r in range(rank)]
    dense = F.array(*(cp_value(F.col("vec"), c, rank=rank) for c in columns))
    sparse = mttkrp(cells, factors, mode, rank).withColumnRenamed("vec", "s")
    joined = factors[mode].join(sparse, "idx", "left").select("idx", "vec", dense.alias("d"), F.coalesce("s", F.array(*([F.lit(0.0)] * rank))).alias("s"))
    move = F.zip_with("d", "s", lambda x, y: x - y)
    return joined.select("idx", F.zip_with("vec", move, lambda x, g: x - F.lit(step) * (g + F.lit(reg) * x)).alias("vec"))


def als_mapreduce(cells: DataFrame, factors: Factors, mode: int, rank: int, keep) -> tuple[DataFrame, int]:
    """The sparse product as strict rounds: for each component and mode a job whose result is written out. Returns it and the jobs."""
    columns, jobs = None, 0
    for r in range(rank):
        now = cells.select(*(f"i{m}" for m in factors), "y")
        for m in factors:
            if m != mode:
                now = keep(now.join(factors[m].select(F.col("idx").alias(f"i{m}"), F.get("vec", F.lit(r)).alias("x")), f"i{m}").withColumn("y", F.col("y") * F.col("x")).drop("x", f"i{m}"))
                jobs += 1
        summed = keep(now.groupBy(F.col(f"i{mode}").alias("idx")).agg(F.sum("y").alias(f"c{r}")))
        jobs += 1
        columns = summed if columns is None else columns.join(summed, "idx")
    return columns.select("idx", F.array(*(f"c{r}" for r in range(rank))).alias("vec")), jobs


def param_server_step(batch: DataFrame, factors: Factors, rank: int, step: float, reg: float, held: Factors | None = None) -> Factors:
    """Workers fetch the rows of a batch, compute gradients of all modes from them and commit the sums to the rows that the server has by then (``held``)."""
    joined = with_rows(batch, factors)
    error = cp_value(*(F.col(f"v{m}") for m in factors), rank=rank) - F.col("y")
    out = {}
    for m in factors:
        others = products(rank, *(F.col(f"v{k}") for k in factors if k != m))
        moves = sums_of(joined.withColumn("idx", F.col(f"i{m}")), [z * error for z in others], F.count(F.lit(1)).alias("n")).withColumnRenamed("vec", "g")
        out[m] = moved((held or factors)[m], moves, F.col("n"), step, reg)
    return out


def param_server_round(cells: DataFrame, factors: Factors, rank: int, step: float, reg: float, batches: int, delay: int, keep, counted: bool = True) -> tuple[Factors, int]:
    """A pass in batches of cells (with obs_id). Each batch reads the rows as they were ``delay`` commits ago; returns the rows and how many were sent (0 if not ``counted``)."""
    states, sent = [factors], 0
    for part in range(batches):
        batch = cells.filter(F.pmod(F.col("obs_id"), F.lit(batches)) == part)
        read = states[max(0, len(states) - 1 - delay)]
        states.append({m: keep(f) for m, f in param_server_step(batch, read, rank, step, reg, states[-1]).items()})
        states = states[-1 - max(delay, 1) :]
        sent += 0 if not counted else 2 * sum(batch.agg(*(F.countDistinct(f"i{m}") for m in factors)).first())  # fetched and committed
    return states[-1], sent


def sgd_pass(cells: pd.DataFrame, factors: list[np.ndarray], step: float, reg: float) -> None:
    """Steps of all modes, an observation after the other, in place; columns i0.. and y."""
    order, rank = len(factors), factors[0].shape[1]
    touched, places = zip(*(np.unique(cells[f"i{m}"].to_numpy(np.int64), return_inverse=True) for m in range(order)), strict=True)
    # a list of numbers for each mode and component, as numpy calls on single rows cost more than the numbers do
    columns = [[column.tolist() for column in f[rows].T] for f, rows in zip(factors, touched, strict=True)]
    steps_of(order, rank)([p.tolist() for p in places], cells["y"].to_numpy(float).tolist(), columns, step, reg)
    for f, rows, found in zip(factors, touched, columns, strict=True):
        f[rows] = np.array(found).T.reshape(-1, rank)


@functools.cache
def steps_of(order: int, rank: int):
    """The loop of ``sgd_pass`` for an order and a rank, written out; products are taken mode after mode, sums component after component."""
    modes = range(order)
    lines = ["def loop(places, y, columns, step, reg):", *(f"  {', '.join(f'F{m}_{r}' for r in range(rank))}, = columns[{m}]" for m in modes)]
    lines += [f"  for y, {', '.join(f'i{m}' for m in modes)} in zip(y, *places):", *(f"    x{m}_{r} = F{m}_{r}[i{m}]" for m in modes for r in range(rank))]
    lines += [f"    e = {' + '.join(' * '.join(f'x{m}_{r}' for m in modes) for r in range(rank))} - y"]
    for m in modes:
        for r in range(rank):
            rest = " * ".join(f"x{k}_{r}" for k in modes if k != m) or "1.0"
            lines += [f"    F{m}_{r}[i{m}] = x{m}_{r} - step * (e * ({rest}) + reg * x{m}_{r})"]
    exec("\n".join(lines), found := {})
    return found["loop"]


def serial_sgd(cells: DataFrame, factors: list[np.ndarray], step: float, reg: float, epochs: int = 1) -> list[np.ndarray]:
    """One machine: the comparator that fits in memory."""
    frame, out = cells.orderBy("obs_id").toPandas(), [f.copy() for f in factors]
    for _ in range(epochs):
        sgd_pass(frame, out, step, reg)
    return out


def stratum_trainer(shared, step: float, reg: float):
    """Trains a worker's cells of a stratum, which come in the order of their numbers, and gives the rows they touch. Cells are held a batch at a time."""

    def train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        columns, touched = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            if columns is None:
                order, rank = len(shared.value), shared.value[0].shape[1]
                columns, touched = [[column.tolist() for column in f.T] for f in shared.value], [np.zeros(len(f), bool) for f in shared.value]
            places = [batch.column(f"i{m}").to_numpy() for m in range(order)]
            for seen, i in zip(touched, places, strict=True):
                seen[i] = True
            steps_of(order, rank)([i.tolist() for i in places], batch.column("y").to_numpy().astype(float).tolist(), columns, step, reg)
        for m, seen in enumerate(touched):
            rows, columns[m] = np.array(columns[m]).T, None
            idx = np.flatnonzero(seen).astype(np.int32)
            for at in range(0, len(idx), 1 << 16):
                part = idx[at : at + (1 << 16)]
                vec = pa.ListArray.from_arrays(pa.array(np.arange(len(part) + 1, dtype=np.int32) * rank), pa.array(rows[part].ravel()))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), m, np.int32)), pa.array(part), vec], ["mode", "idx", "vec"])

    return train


def stratified_sgd(spark: SparkSession, placed: DataFrame, factors: list[np.ndarray], parts: int, step: float, reg: float) -> tuple[list[np.ndarray], int]:
    """A job for each stratum: its workers share no row of any mode; a barrier after each. ``placed`` has worker and stratum."""
    checked(factors)
    barriers, placed, factors = 0, placed.persist(), [f.copy() for f in factors]
    for stratum in range(parts ** (len(factors) - 1)):
        cells = dealt(placed.filter(F.col("stratum") == stratum).select("worker", "obs_id", *(f"i{m}" for m in range(len(factors))), "y"), F.col("worker"), parts).sortWithinPartitions("worker", "obs_id")
        shared = spark.sparkContext.broadcast(factors)
        try:
            found = cells.mapInArrow(stratum_trainer(shared, step, reg), "mode int, idx int, vec array<double>").toArrow()
        finally:
            shared.destroy()
        for batch in found.to_batches():
            mode, idx, vec = batch.column("mode").to_numpy(), batch.column("idx").to_numpy(), batch.column("vec").flatten().to_numpy().reshape(batch.num_rows, -1)
            for m in np.unique(mode).tolist():
                factors[m][idx[mode == m]] = vec[mode == m]
        barriers += 1
    placed.unpersist()
    return factors, barriers


def als_local(cells: pd.DataFrame, sizes: list[int], rank: int, ridge: float, rounds: int, seed: int = 0) -> list[np.ndarray]:
    rng = np.random.default_rng(seed)
    factors = [rng.random((n, rank)) + 0.5 for n in sizes]
    index = [cells[f"i{m}"].to_numpy(np.int64) for m in range(len(sizes))]
    y = cells["y"].to_numpy(float)
    for _ in range(rounds):
        for m in range(len(sizes)):
            z = np.prod([factors[k][index[k]] for k in range(len(sizes)) if k != m], 0)
            a = np.zeros((sizes[m], rank, rank)) + ridge * np.eye(rank)
            b = np.zeros((sizes[m], rank))
            np.add.at(a, index[m], z[:, :, None] * z[:, None, :])
            np.add.at(b, index[m], z * y[:, None])
            seen = np.unique(index[m])
            factors[m][seen] = np.linalg.solve(a[seen], b[seen][:, :, None])[:, :, 0]
    return factors


def tucker_local(dense: np.ndarray, weight: np.ndarray, ranks: list[int], rounds: int = 20, ridge: float = 1e-6, seed: int = 0):
    """Weighted Tucker by alternating least squares over each factor and the core; dense, for small tensors."""
    rng = np.random.default_rng(seed)
    factors = [rng.standard_normal((n, r)) for n, r in zip(dense.shape, ranks, strict=True)]
    core = rng.standard_normal(ranks)
    for _ in range(rounds):
        for m in range(dense.ndim):
            t = core
            for k in range(dense.ndim):
                if k != m:
                    t = np.moveaxis(np.tensordot(factors[k], t, (1, k)), 0, k)
            design = np.moveaxis(t, m, 0).reshape(ranks[m], -1)
            x, w = (np.moveaxis(a, m, 0).reshape(dense.shape[m], -1) for a in (dense, weight))
            for i in range(dense.shape[m]):
                d = design * w[i]
                factors[m][i] = np.linalg.solve(d @ design.T + ridge * np.eye(ranks[m]), d @ x[i])
        design = factors[0]
        for f in factors[1:]:
            design = np.einsum("ia,jb->ijab", design, f).reshape(design.shape[0] * f.shape[0], -1)
        w = weight.ravel()
        core = np.linalg.solve((design * w[:, None]).T @ design + ridge * np.eye(design.shape[1]), (design * w[:, None]).T @ dense.ravel()).reshape(ranks)
    return core, factors


def wopt_local(dense: np.ndarray, weight: np.ndarray, rank: int, step: float = 0.01, rounds: int = 200, seed: int = 0) -> list[np.ndarray]:
    """Weighted CP of a small dense tensor by batch gradients."""
    rng = np.random.default_rng(seed)
    factors = [rng.random((n, rank)) for n in dense.shape]
    letters = "abcdefg"[: dense.ndim]
    for _ in range(rounds):
        guess = np.einsum(",".join(f"{x}r" for x in letters) + "->" + letters, *factors)
        error = weight * (guess - dense)
        moves = [np.einsum(f"{letters}," + ",".join(f"{x}r" for k, x in enumerate(letters) if k != m) + f"->{letters[m]}r", error, *(f for k, f in enumerate(factors) if k != m)) for m in range(dense.ndim)]
        for f, g in zip(factors, moves, strict=True):
            f -= step * g
    return factors


def constant_rmse(cells: DataFrame, value: float) -> DataFrame:
    return cells.agg(F.sqrt(F.avg((F.col("y") - value) * (F.col("y") - value))).alias("rmse"))


def mean_rmse(cells: DataFrame) -> DataFrame:
    return cells.agg(F.stddev_pop("y").alias("rmse"))


def bias_rmse(cells: DataFrame, modes: list[str]) -> DataFrame:
    """The global mean with each mode's mean deviation."""
    mean = cells.agg(F.avg("y").alias("mean"))
    out = cells.crossJoin(F.broadcast(mean)).withColumn("guess", F.col("mean"))
    for m in modes:
        dev = F.avg(F.col("y") - F.col("mean")).over(Window.partitionBy(m))
        out = out.withColumn("guess", F.col("guess") + dev)
    return out.agg(F.sqrt(F.avg((F.col("y") - F.col("guess")) * (F.col("y") - F.col("guess")))).alias("rmse"))


def item_neighbours(cells: DataFrame, user: str, item: str, k: int, least_common: int = 2) -> DataFrame:
    """(a, b, common, cosine): the best partners of each item by the cosine of their common users' values."""
    each = cells.groupBy(user, item).agg(F.avg("y").alias("y"))
    a, b = each.select(user, F.col(item).alias("a"), F.col("y").alias("ya")), each.select(user, F.col(item).alias("b"), F.col("y").alias("yb"))
    pairs = a.join(b, user).filter("a != b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("common"), (F.sum(F.col("ya") * F.col("yb")) / F.sqrt(F.sum(F.col("ya") * F.col("ya")) * F.sum(F.col("yb") * F.col("yb")))).alias("cosine"))
    ranked = pairs.filter(F.col("common") >= least_common).withColumn("rank", F.row_number().over(Window.partitionBy("a").orderBy(F.desc(F.round("cosine", 9)), F.desc("common"), "b")))
    return ranked.filter(F.col("rank") <= k)
