"""From a table to a coordinate tensor: modes, measure, dictionaries, duplicates, splits and profiles."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tensormill.sources.shared import checkpoint_dir, keeper

#: Keys up to which a dictionary is numbered by one window; above, by ranges and offsets.
WINDOW_KEYS = 1_000_000
#: Bytes of a table's files from which on its modes and measure are written once, as every dictionary and the cells read them again.
WRITTEN_BYTES = 32 << 20
COLLAPSE = {"mean": F.avg, "sum": F.sum, "max": F.max, "min": F.min}


@dataclass
class Tensor:
    """Coordinates i0..i{K-1} with y, and one dictionary (idx, key) for each mode."""

    cells: DataFrame
    dictionaries: list[DataFrame] = field(default_factory=list)

    @property
    def order(self) -> int:
        return len(self.modes)

    @property
    def modes(self) -> list[str]:
        return [c for c in self.cells.columns if c[0] == "i" and c[1:].isdigit()]

    def sizes(self) -> list[int]:
        """One pass over the cells; a row for the driver."""
        row = self.cells.agg(*(F.max(m).alias(m) for m in self.modes)).first()
        return [0 if x is None else x + 1 for x in row]


def dense_index(keys: DataFrame, columns: list[str], name: str, known_size: int | None = None) -> DataFrame:
    """Numbers distinct rows from 0 in the order of ``columns``.

    Few keys are numbered by a window. Many are range partitioned and sorted; a pass counts the partitions, a second adds the
    offsets, of which there is one for each partition. The sorted keys are written between, so that both see the same ranges.
    """
    small = known_size is not None and known_size <= WINDOW_KEYS
    if small:
        return keys.withColumn(name, (F.row_number().over(Window.orderBy(*columns)) - 1).cast("long"))
    ranged = keys.repartitionByRange(*columns).sortWithinPartitions(*columns)
    marked = keeper(keys.sparkSession)(ranged.withColumn("__id", F.monotonically_increasing_id()))
    counts = marked.groupBy(F.shiftright("__id", 33).alias("__part")).agg(F.count(F.lit(1)).alias("n"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = counts.select("__part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("__offset"))
    joined = marked.join(F.broadcast(offsets), F.shiftright("__id", 33) == offsets["__part"])
    return joined.withColumn(name, F.col("__offset") + F.col("__id").bitwiseAND((1 << 33) - 1)).drop("__id", "__part", "__offset")


def running_sum(rows: DataFrame, columns: list[str], value: str, name: str) -> tuple[DataFrame, int]:
    """The running sum of a column in the order of ``columns``, and its total.

    Rows are range partitioned and sorted, a pass sums up the partitions, windows run inside each; the offsets are a row for each partition.
    """
    checkpoint_dir(rows.sparkSession)
    ranged = rows.repartitionByRange(*columns).sortWithinPartitions(*columns).withColumn("__part", F.spark_partition_id()).checkpoint()
    sums = ranged.groupBy("__part").agg(F.sum(value).alias("__sum"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = sums.select("__part", "__sum", F.coalesce(F.sum("__sum").over(before), F.lit(0)).alias("__offset"))
    inside = F.sum(value).over(Window.partitionBy("__part").orderBy(*columns).rowsBetween(Window.unboundedPreceding, Window.currentRow))
    joined = ranged.withColumn("__inside", inside).join(F.broadcast(offsets.drop("__sum")), "__part")
    total = sums.agg(F.sum("__sum")).first()[0] or 0
    return joined.withColumn(name, F.col("__inside") + F.col("__offset")).drop("__part", "__inside", "__offset"), total


def distinct_keys(table: DataFrame, modes: dict[str, Column]) -> dict[str, int]:
    """Approximate sizes of the modes in one pass; they only choose the way of numbering."""
    row = table.agg(*(F.approx_count_distinct(c).alias(m) for m, c in modes.items())).first()
    return row.asDict()


def from_table(table: DataFrame, modes: list[Column], measure: Column | None = None, how: str = "mean", nulls: str = "drop") -> Tensor:
    """Columns become modes with dense indices in key order, duplicate cells are collapsed.

    ``measure`` None counts rows. ``nulls``: drop rows with a null key or measure, or raise an error.
    """
    names = {f"k{i}": c for i, c in enumerate(modes)}
    value = F.lit(1.0) if measure is None else measure.cast("double")
    rows = table.select(*(c.alias(n) for n, c in names.items()), value.alias("y"))
    bad = None
    for c in rows.columns:
        bad = F.col(c).isNull() if bad is None else bad | F.col(c).isNull()
    if nulls == "error" and rows.filter(bad).limit(1).count():
        raise ValueError("null key or measure")
    rows = rows.filter(~bad)
    if leaf_bytes(rows) >= WRITTEN_BYTES:
        rows = keeper(rows.sparkSession)(rows)
    sizes = distinct_keys(rows, {n: F.col(n) for n in names})
    dictionaries = []
    cells = rows
    for i, n in enumerate(names):
        d = dense_index(rows.select(F.col(n).alias("key")).distinct(), ["key"], "idx", int(sizes[n] * 1.2)).select("idx", "key")
        dictionaries.append(d)
        cells = cells.join(d.select(F.col("idx").cast("int").alias(f"i{i}"), F.col("key").alias(n)), n)
    cells = cells.select(*(f"i{i}" for i in range(len(modes))), "y")
    return Tensor(collapse(cells, "sum" if measure is None else how), dictionaries)


def leaf_bytes(frame: DataFrame) -> int:
    """Bytes of what a frame's plan reads, as Catalyst knows them."""
    leaves = frame._jdf.queryExecution().optimizedPlan().collectLeaves()
    return sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))


def collapse(cells: DataFrame, how: str) -> DataFrame:
    if how == "keep":
        return cells
    modes = [c for c in cells.columns if c != "y"]
    return cells.groupBy(*modes).agg(COLLAPSE[how]("y").alias("y"))


def with_obs_id(cells: DataFrame, known_size: int | None = None) -> DataFrame:
    """Numbers the cells in the order of their coordinates and measure."""
    return dense_index(cells, cells.columns, "obs_id", known_size)


def split_hash(obs_id: Column) -> Column:
    return F.pmod(obs_id * 7919 + 13, F.lit(100))


def words(table: DataFrame, keys: list[str], text: str, stop_share: float | None = 0.5) -> DataFrame:
    """(keys, word) of each word of each text, without words that more than this share of the texts hold."""
    each = table.select(*keys, F.explode(F.regexp_extract_all(F.lower(text), F.lit(r"\p{L}+"), 0)).alias("word"))
    if stop_share is None:
        return each
    held = each.distinct().groupBy("word").agg(F.count(F.lit(1)).alias("texts"))
    total = table.agg(F.count(F.lit(1)).alias("total"))
    # one row against few: at most keys / share words are that frequent
    stop = held.join(F.broadcast(total), F.col("texts") > F.col("total") * stop_share).select("word")
    return each.join(F.broadcast(stop), "word", "left_anti").select(*keys, "word")


def profile(tensor: Tensor) -> DataFrame:
    """(mode, size, cells, largest, mean, p99, skew) in one pass over the cells by grouping sets, then one over the keys."""
    modes = tensor.modes
    each = tensor.cells.groupingSets([[F.col(m)] for m in modes], *modes).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("g"))
    # in a grouping id the bit of a kept column is 0
    which = F.coalesce(*(F.when(F.col("g") == (1 << len(modes)) - 1 - (1 << (len(modes) - 1 - k)), F.lit(k)) for k in range(len(modes))))
    return each.select(which.alias("mode"), "n").groupBy("mode").agg(
        F.count(F.lit(1)).alias("size"), F.sum("n").alias("cells"), F.max("n").alias("largest"), (F.sum("n") / F.count(F.lit(1))).alias("mean"), F.percentile_approx("n", 0.99, 10_000).alias("p99"), (F.max("n") * F.count(F.lit(1)) / F.sum("n")).alias("skew"))


def choose_rotor(profiled: DataFrame, cores: int) -> DataFrame:
    """One row (mode, size): the smallest mode larger than the number of cores, or else the largest."""
    fits = F.col("size") > cores
    return profiled.agg(F.coalesce(F.min(F.when(fits, F.struct("size", "mode"))), F.max(F.struct("size", F.negative("mode").alias("mode")))).alias("best"), F.max(fits).alias("any")).select(
        F.when(F.col("any"), F.col("best.mode")).otherwise(F.negative("best.mode")).cast("int").alias("mode"), F.col("best.size").alias("size"))


def bucket_time(c: Column, unit: str = "month") -> Column:
    return F.date_trunc(unit, c)


def rescale(c: Column, low: float, high: float, to_low: float = 1.0, to_high: float = 5.0) -> Column:
    return (c - low) / (high - low) * (to_high - to_low) + to_low


def minimum_support(cells: DataFrame, mode: str, least: int) -> DataFrame:
    frequent = cells.groupBy(mode).agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least).select(mode)
    return cells.join(frequent, mode, "left_semi")


def sub_tensor(cells: DataFrame, where: dict[str, list[int]]) -> DataFrame:
    for mode, keys in where.items():
        cells = cells.filter(F.col(mode).isin(keys))
    return cells
