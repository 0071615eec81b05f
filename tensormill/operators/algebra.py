"""Tensor algebra over coordinates and factor frames (idx, vec); nothing of the size of a Khatri-Rao product is ever built."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.functions.vec import component_sums, cp_value, hadamard, hashed_entry, products, scaled, sums_of, total

BROADCAST_BYTES = 64 << 20


def init_factor(spark: SparkSession, size: int, rank: int, mode: int, low: float = 0.5, spread: float = 1.0, seed: int = 0, modulus: int = 1009) -> DataFrame:
    """(idx, vec) by an integer hash, made in place without a shuffle."""
    entry = lambda r: F.lit(low) + F.lit(spread) * hashed_entry(F.col("id"), F.lit(r), mode, modulus, seed) / F.lit(float(modulus))
    return spark.range(size).select(F.col("id").cast("int").alias("idx"), F.array(*(entry(r) for r in range(rank))).alias("vec"))


def integer_factor(spark: SparkSession, size: int, rank: int, mode: int) -> DataFrame:
    """Entries 1 to 7: sums of products are exact."""
    return spark.range(size).select(F.col("id").cast("int").alias("idx"), F.array(*((1 + hashed_entry(F.col("id"), F.lit(r), mode, 7)).cast("double") for r in range(rank))).alias("vec"))


def factor_size(factor: DataFrame) -> int:
    return int(factor._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def with_rows(cells: DataFrame, factors: dict[int, DataFrame]) -> DataFrame:
    """Adds v{mode}: the factor row of each cell. A factor is broadcast if Catalyst knows it to be small, else joined by shuffle."""
    for mode, factor in factors.items():
        side = factor.select(F.col("idx").alias(f"i{mode}"), F.col("vec").alias(f"v{mode}"))
        cells = cells.join(F.broadcast(side) if factor_size(factor) <= BROADCAST_BYTES else side, f"i{mode}")
    return cells


def predicted(cells: DataFrame, factors: dict[int, DataFrame], rank: int | None = None) -> DataFrame:
    joined = with_rows(cells, factors)
    return joined.withColumn("y_hat", cp_value(*(F.col(f"v{m}") for m in factors), rank=rank)).drop(*(f"v{m}" for m in factors))


def uniform_factor(spark: SparkSession, size: int, rank: int, mode: int, low: float = 0.0, high: float = 1.0, seed: int = 0) -> DataFrame:
    return init_factor(spark, size, rank, mode, low, high - low, seed, 1_000_003)


def normal_factor(spark: SparkSession, size: int, rank: int, mode: int, scale: float = 1.0, seed: int = 0, modulus: int = 1_000_003) -> DataFrame:
    """Normal entries from two hashed uniform ones each."""
    share = lambda r, s: (hashed_entry(F.col("id"), F.lit(r), mode, modulus, s) + F.lit(0.5)) / F.lit(float(modulus))
    entry = lambda r: F.lit(scale) * F.sqrt(F.lit(-2.0) * F.log(share(r, seed))) * F.cos(F.lit(2 * np.pi) * share(r, seed + 1))
    return spark.range(size).select(F.col("id").cast("int").alias("idx"), F.array(*(entry(r) for r in range(rank))).alias("vec"))


def column_number(mode: int, sizes: list[int]) -> Column:
    """The column of an unfolding, as long where 64 bits suffice, else as decimal(38)."""
    others = [m for m in range(len(sizes)) if m != mode]
    product = int(np.prod([sizes[m] for m in others], dtype=object))
    if product >= 10**38:
        raise ValueError("column numbers exceed 38 digits")
    kind = "long" if product < 1 << 63 else "decimal(38,0)"
    stride, col = 1, F.lit(0).cast(kind)
    for m in others:
        # a product of two decimals would lose digits beyond 38: both factors are kept as narrow as they are
        scale = F.lit(stride).cast("long") if kind == "long" else F.lit(str(stride)).cast(f"decimal({len(str(stride))},0)")
        index = F.col(f"i{m}").cast("long" if kind == "long" else f"decimal({len(str(max(sizes[m] - 1, 1)))},0)")
        col = (col + index * scale).cast(kind)
        stride *= sizes[m]
    return col


def unfold(cells: DataFrame, mode: int, sizes: list[int]) -> DataFrame:
    """(row, col, y): the column number runs through the other modes, the first of them fastest."""
    col = column_number(mode, sizes)
    return cells.select(F.col(f"i{mode}").alias("row"), col.alias("col"), "y")


def mode_product(cells: DataFrame, mode: int, matrix: DataFrame) -> DataFrame:
    """Product along a mode with a matrix given as (row, col, value)."""
    others = [c for c in cells.columns if c not in ("y", "obs_id", f"i{mode}")]
    joined = cells.join(matrix, cells[f"i{mode}"] == matrix["col"])
    return joined.groupBy(F.col("row").alias(f"i{mode}"), *others).agg(F.sum(F.col("y") * F.col("value")).alias("y"))


def mttkrp(cells: DataFrame, factors: dict[int, DataFrame], mode: int, rank: int) -> DataFrame:
    """(idx, vec): for each row of a mode the sum of y times the product of the other modes' rows."""
    others = {m: f for m, f in factors.items() if m != mode}
    joined = with_rows(cells, others).withColumn("idx", F.col(f"i{mode}"))
    return sums_of(joined, [p * F.col("y") for p in products(rank, *(F.col(f"v{m}") for m in others))])


def spmv_mttkrp(cells: DataFrame, factors: dict[int, DataFrame], mode: int, rank: int) -> DataFrame:
    """The same by collapsing one mode after the other, as matrix-vector products would."""
    others = [m for m in factors if m != mode]
    now, left = cells.select(*(f"i{m}" for m in factors), F.array(*([F.col("y")] * rank)).alias("z")), [mode, *others]
    for m in others:
        left.remove(m)
        joined = with_rows(now, {m: factors[m]})
        parts = {f"z{r}": p for r, p in enumerate(products(rank, F.col("z"), F.col(f"v{m}")))}
        now = joined.select(*(f"i{x}" for x in left), *(p.alias(n) for n, p in parts.items())).groupBy(*(f"i{x}" for x in left)).agg(F.array(*(F.sum(n) for n in parts)).alias("z"))
    return now.select(F.col(f"i{mode}").alias("idx"), F.col("z").alias("vec"))


def gram(factor: DataFrame, rank: int) -> DataFrame:
    """(r, s, value) of the product of a factor with itself: rank squared sums, partial before the shuffle."""
    pairs = [(r, s) for r in range(rank) for s in range(rank)]
    sums = factor.agg(*(F.sum(F.get("vec", F.lit(r)) * F.get("vec", F.lit(s))).alias(f"g{r}_{s}") for r, s in pairs))
    each = F.array(*(F.struct(F.lit(r).alias("r"), F.lit(s).alias("s"), F.col(f"g{r}_{s}").alias("value")) for r, s in pairs))
    return sums.select(F.explode(each).alias("g")).select("g.*")


def cross_gram(a: DataFrame, b: DataFrame, rank_a: int, rank_b: int) -> DataFrame:
    joined = a.select("idx", F.col("vec").alias("u")).join(b.select("idx", F.col("vec").alias("v")), "idx")
    pairs = [(r, s) for r in range(rank_a) for s in range(rank_b)]
    sums = joined.agg(*(F.sum(F.get("u", F.lit(r)) * F.get("v", F.lit(s))).alias(f"g{r}_{s}") for r, s in pairs))
    each = F.array(*(F.struct(F.lit(r).alias("r"), F.lit(s).alias("s"), F.col(f"g{r}_{s}").alias("value")) for r, s in pairs))
    return sums.select(F.explode(each).alias("g")).select("g.*")


def gram_product(factors: list[DataFrame], rank: int) -> DataFrame:
    """Element-wise product of the Grams."""
    grams = [gram(f, rank).withColumnRenamed("value", f"x{k}") for k, f in enumerate(factors)]
    joined = reduce(lambda a, b: a.join(b, ["r", "s"]), grams)
    return joined.select("r", "s", reduce(lambda a, b: a * b, (F.col(f"x{k}") for k in range(len(grams)))).alias("value"))


def squared_norm(factors: list[DataFrame], rank: int) -> DataFrame:
    """(value): the squared norm of a CP tensor over all cells, without the cells."""
    return gram_product(factors, rank).agg(F.sum("value").alias("value"))


def as_matrix(gram_rows: DataFrame, rank: int) -> np.ndarray:
    out = np.zeros((rank, rank))
    for x in gram_rows.collect():  # rank squared rows
        out[x.r, x.s] = x.value
    return out


def khatri_rao(a: DataFrame, b: DataFrame) -> DataFrame:
    """(i, j, vec) of two small factors; for tests, the engine never needs it."""
    return a.select(F.col("idx").alias("i"), F.col("vec").alias("u")).crossJoin(F.broadcast(b.select(F.col("idx").alias("j"), F.col("vec").alias("v")))).select("i", "j", hadamard(F.col("u"), F.col("v")).alias("vec"))


def outer_product(vectors: list[DataFrame]) -> DataFrame:
    """(i0, i1, ..., y) of vectors given as (idx, value): a rank-one tensor, all of it; for small ones."""
    out = None
    for m, v in enumerate(vectors):
        side = v.select(F.col("idx").alias(f"i{m}"), F.col("value").alias(f"x{m}"))
        out = side if out is None else out.crossJoin(F.broadcast(side))
    return out.select(*(f"i{m}" for m in range(len(vectors))), reduce(lambda a, b: a * b, (F.col(f"x{m}") for m in range(len(vectors)))).alias("y"))


def kronecker(a: DataFrame, b: DataFrame, rows_b: int, cols_b: int) -> DataFrame:
    """(row, col, value) of the Kronecker product of two matrices given like that; the second one is broadcast, it is a small one."""
    joined = a.select(F.col("row").alias("ra"), F.col("col").alias("ca"), F.col("value").alias("va")).crossJoin(F.broadcast(b))
    return joined.select((F.col("ra") * rows_b + F.col("row")).alias("row"), (F.col("ca") * cols_b + F.col("col")).alias("col"), (F.col("va") * F.col("value")).alias("value"))


def pseudo_inverse(gram_rows: DataFrame, rank: int) -> DataFrame:
    """(r, s, value): the pseudo-inverse of a rank by rank matrix, taken on the driver."""
    inverse = np.linalg.pinv(as_matrix(gram_rows, rank))
    return gram_rows.sparkSession.createDataFrame([(r, s, float(inverse[r, s])) for r in range(rank) for s in range(rank)], "r int, s int, value double")


def tucker_value(core: np.ndarray, vectors: list[Column]) -> Column:
    """The value of a cell of core times factors, from its rows; the core is small and becomes literals."""
    terms = []
    for at in np.ndindex(core.shape):
        if core[at]:
            terms.append(reduce(lambda a, b: a * b, (F.get(v, F.lit(int(k))) for v, k in zip(vectors, at, strict=True)), F.lit(float(core[at]))))
    return reduce(lambda a, b: a + b, terms, F.lit(0.0))


def tucker_predicted(cells: DataFrame, core: np.ndarray, factors: dict[int, DataFrame]) -> DataFrame:
    joined = with_rows(cells, factors)
    return joined.withColumn("y_hat", tucker_value(core, [F.col(f"v{m}") for m in factors])).drop(*(f"v{m}" for m in factors))


def subproblem(cells: DataFrame, factors: dict[int, DataFrame], rotor: int, anchor: int) -> DataFrame:
    """(row, col, weight, y): with its mirrors fixed a stage is a matrix factorisation whose cells have a weight for each component."""
    mirrors = {m: f for m, f in factors.items() if m not in (rotor, anchor)}
    joined = with_rows(cells, mirrors)
    return joined.select(F.col(f"i{rotor}").alias("row"), F.col(f"i{anchor}").alias("col"), hadamard(*(F.col(f"v{m}") for m in mirrors)).alias("weight"), "y")


def unfolding_sketch(cells: DataFrame, mode: int, sizes: list[int], width: int, seed: int = 0) -> np.ndarray:
    """An unfolding times a matrix of hashed signs, (size of the mode, width): one pass, partial sums before the shuffle."""
    col = column_number(mode, sizes)
    sign = lambda k: F.when(F.pmod(F.xxhash64(col, F.lit(seed * 1000 + k)), F.lit(2)) == 0, F.col("y")).otherwise(-F.col("y"))
    sums = cells.groupBy(F.col(f"i{mode}").alias("idx")).agg(*(F.sum(sign(k)).alias(f"s{k}") for k in range(width))).toPandas()
    out = np.zeros((sizes[mode], width))
    out[sums["idx"]] = sums[[f"s{k}" for k in range(width)]].to_numpy()
    return out


def project(cells: DataFrame, bases: dict[int, np.ndarray]) -> np.ndarray:
    """The tensor times the transposes of the bases, one mode after the other, each sum a shuffle on what is left; a small dense core."""
    spark, order, now = cells.sparkSession, len(bases), cells
    for m in sorted(bases, key=lambda m: -len(bases[m])):  # the longest mode goes first
        rows = [(int(k), int(i), float(x)) for (i, k), x in np.ndenumerate(bases[m])]
        matrix = spark.createDataFrame(rows, "row int, col int, value double")
        now = mode_product(now.select(*(f"i{k}" for k in range(order)), "y"), m, matrix)
    core = np.zeros([bases[m].shape[1] for m in range(order)])
    for r in now.collect():  # as many rows as the core has entries
        core[tuple(r[f"i{m}"] for m in range(order))] = r.y
    return core


def hosvd(cells: DataFrame, sizes: list[int], ranks: list[int], extra: int = 8, turns: int = 1) -> tuple[np.ndarray, list[np.ndarray]]:
    """Orthonormal factors and the core: the leading left vectors of each unfolding, found from random sketches of it.

    ``turns`` passes multiply by the unfolding and its transpose. Bases are as long as the modes and live on the driver, checked against the
    bound of a broadcast; unfoldings never leave the cells.
    """
    spark, bases = cells.sparkSession, {}
    for m, size in enumerate(sizes):
        width = min(size, ranks[m] + extra)
        if 8 * size * width > BROADCAST_BYTES:
            raise ValueError("a basis exceeds the bound of a broadcast")
        basis = np.linalg.qr(unfolding_sketch(cells, m, sizes, width, m))[0]
        for _ in range(turns + 1):
            frame = spark.createDataFrame([(i, [float(x) for x in row]) for i, row in enumerate(basis)], "i int, q array<double>")
            keyed = cells.join(F.broadcast(frame), F.col(f"i{m}") == F.col("i")).withColumn("col", column_number(m, sizes))
            across = keyed.groupBy("col").agg(component_sums(scaled(F.col("q"), F.col("y")), width).alias("p"))
            back = cells.withColumn("col", column_number(m, sizes)).join(across, "col").groupBy(F.col(f"i{m}").alias("idx")).agg(component_sums(scaled(F.col("p"), F.col("y")), width).alias("z")).toPandas()
            full = np.zeros((size, width))
            full[back["idx"]] = np.array(back["z"].tolist())
            u, _, _ = np.linalg.svd(full, full_matrices=False)
            basis = u
        bases[m] = basis[:, : ranks[m]]
    return project(cells, bases), [bases[m] for m in range(len(sizes))]


def spectral_norm(cells: DataFrame, mode: int, sizes: list[int], turns: int = 12) -> float:
    """The largest singular value of an unfolding by power iteration; a vector as long as the mode is on the driver."""
    spark, x = cells.sparkSession, np.ones(sizes[mode]) / np.sqrt(sizes[mode])
    numbered, value = cells.select(F.col(f"i{mode}").alias("idx"), column_number(mode, sizes).alias("col"), "y"), 0.0
    for _ in range(turns):
        frame = spark.createDataFrame([(i, float(v)) for i, v in enumerate(x)], "idx int, x double")
        across = numbered.join(F.broadcast(frame), "idx").groupBy("col").agg(F.sum(F.col("y") * F.col("x")).alias("p"))
        back = numbered.join(across, "col").groupBy("idx").agg(F.sum(F.col("y") * F.col("p")).alias("z")).toPandas()
        new = np.zeros(sizes[mode])
        new[back["idx"]] = back["z"]
        size = float(np.linalg.norm(new))
        value, x = np.sqrt(size), new / max(size, 1e-300)
    return float(value)


def fro_norm(cells: DataFrame) -> DataFrame:
    return cells.agg(F.sqrt(F.sum(F.col("y") * F.col("y"))).alias("norm"))


def residuals(cells: DataFrame, factors: dict[int, DataFrame], rank: int | None = None) -> DataFrame:
    return predicted(cells, factors, rank).withColumn("e", F.col("y_hat") - F.col("y"))


def rmse(cells: DataFrame, factors: dict[int, DataFrame], rank: int | None = None) -> DataFrame:
    return residuals(cells, factors, rank).agg(F.sqrt(F.avg(F.col("e") * F.col("e"))).alias("rmse"), F.count(F.lit(1)).alias("cells"))


def objective(cells: DataFrame, factors: dict[int, DataFrame], reg: float, half: bool = True) -> DataFrame:
    """Squared residuals and, once for each observation, the squared norms of its rows."""
    joined = with_rows(cells, factors)
    vectors = [F.col(f"v{m}") for m in factors]
    error = cp_value(*vectors) - F.col("y")
    penalty = reduce(lambda a, b: a + b, (total(hadamard(v, v)) for v in vectors))
    return joined.agg((F.lit(0.5 if half else 1.0) * F.sum(error * error)).alias("loss"), (F.lit(reg) * F.sum(penalty)).alias("penalty"))


def all_cell_loss(cells: DataFrame, factors: dict[int, DataFrame], rank: int, sizes: list[int]) -> DataFrame:
    """(squares, loss): the squared difference to the tensor whose missing cells are 0 over all cells, by the Gram identity, and its root mean."""
    observed = predicted(cells, factors).agg(F.sum(F.col("y") * F.col("y")).alias("xx"), F.sum(F.col("y") * F.col("y_hat")).alias("xf"))
    return observed.crossJoin(F.broadcast(squared_norm(list(factors.values()), rank))).select((F.col("xx") - 2 * F.col("xf") + F.col("value")).alias("squares")).withColumn("loss", F.sqrt(F.col("squares") / float(np.prod(sizes, dtype=float))))


def model_distance(a: list[DataFrame], b: list[DataFrame], rank_a: int, rank_b: int) -> float:
    """Squared difference of two CP tensors over all cells from cross Grams: small matrices on the driver."""
    def inner(u: list[DataFrame], v: list[DataFrame], ru: int, rv: int) -> float:
        out = np.ones((ru, rv))
        for x, y in zip(u, v, strict=True):
            m = np.zeros((ru, rv))
            for g in cross_gram(x, y, ru, rv).collect():
                m[g.r, g.s] = g.value
            out *= m
        return float(out.sum())

    return inner(a, a, rank_a, rank_a) - 2 * inner(a, b, rank_a, rank_b) + inner(b, b, rank_b, rank_b)


def true_rmse(a: list[DataFrame], b: list[DataFrame], rank_a: int, rank_b: int, sizes: list[int]) -> float:
    """Root mean square difference of a fitted and a true CP tensor over all cells."""
    return float(np.sqrt(max(model_distance(a, b, rank_a, rank_b), 0.0) / np.prod(sizes, dtype=float)))


def gradient_step(cells: DataFrame, factors: dict[int, DataFrame], mode: int, rank: int, step: float, reg: float) -> DataFrame:
    """One batch step of a mode on the observed cells; the penalty counts once for each observation."""
    joined = with_rows(cells, factors)
    error = cp_value(*(F.col(f"v{m}") for m in factors), rank=rank) - F.col("y")
    others = products(rank, *(F.col(f"v{m}") for m in factors if m != mode))
    moves = sums_of(joined.withColumn("idx", F.col(f"i{mode}")), [z * error for z in others], F.count(F.lit(1)).alias("n")).withColumnRenamed("vec", "g")
    return moved(factors[mode], moves, F.col("n"), step, reg)


def moved(factor: DataFrame, moves: DataFrame, count: Column, step: float, reg: float) -> DataFrame:
    """Rows without a move stay."""
    joined = factor.join(moves, "idx", "left")
    new = F.zip_with("vec", "g", lambda x, g: x - F.lit(step) * (g + F.lit(reg) * count * x))
    return joined.select("idx", F.coalesce(new, F.col("vec")).alias("vec"))
