"""Functions for SQL: the score of a cell by an Arrow function, the parts of a cell by a table function, sketches of modes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def stacked(vectors: pa.Array) -> np.ndarray:
    """Rows of equally long lists as a matrix; null rows are not allowed."""
    flat = vectors.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(vectors), -1) if len(vectors) else flat.reshape(0, 0)


def cp_score():
    """An Arrow function of the rows of a cell, one array column each."""

    @F.arrow_udf("double")
    def score(*vectors: pa.Array) -> pa.Array:
        product = stacked(vectors[0])
        for v in vectors[1:]:
            product = product * stacked(v)
        total = np.zeros(len(product))
        for r in range(product.shape[1]):
            total += product[:, r]
        return pa.array(total)

    return score


class CellParts:
    """Table function: (component, part) of the value of a cell from its three rows."""

    def eval(self, u: list[float], v: list[float], w: list[float]) -> Iterator[tuple[int, float]]:
        for r, (a, b, c) in enumerate(zip(u, v, w, strict=True)):
            yield r, a * b * c


def register(spark: SparkSession) -> None:
    """``cp_score(u, v, w)`` and ``cell_parts(u, v, w)`` for SQL."""
    spark.udf.register("cp_score", cp_score())
    spark.udtf.register("cell_parts", F.udtf(CellParts, returnType="component int, part double"))


def mode_sketches(cells: DataFrame, modes: list[str]) -> DataFrame:
    """(mode, size, median_y, p99_y) by sketches: a pass over the cells, whose partial results are merged and could be stored and merged again."""
    out = None
    for k, m in enumerate(modes):
        part = cells.agg(F.hll_sketch_estimate(F.hll_sketch_agg(m, 14)).alias("size"), F.expr("kll_sketch_agg_double(y)").alias("s"))
        part = part.select(F.lit(k).alias("mode"), "size", F.expr("kll_sketch_get_quantile_double(s, 0.5D)").alias("median_y"), F.expr("kll_sketch_get_quantile_double(s, 0.99D)").alias("p99_y"))
        out = part if out is None else out.union(part)
    return out


def heavy_rows(cells: DataFrame, mode: str, share: float) -> DataFrame:
    """(idx, n) of rows with at least this share of all cells, exactly; partial counts before the shuffle."""
    counted = cells.groupBy(F.col(mode).alias("idx")).agg(F.count(F.lit(1)).alias("n"))
    total = cells.agg(F.count(F.lit(1)).alias("total"))
    return counted.join(F.broadcast(total), F.col("n") >= F.col("total") * share).select("idx", "n")
