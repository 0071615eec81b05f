"""Placement: blocks of modes, copies of the observations by anchor, skew-aware ranges and the split of a budget."""

from __future__ import annotations

import os
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tensormill.operators.build import running_sum
from tensormill.operators.kernel import BlockSorter, WaveNumbers


def role_schedule(order: int, rotor: int, stages: int) -> list[tuple[int, int, list[int]]]:
    """(anchor, next anchor, mirrors) of each stage: the anchor goes around the modes other than the rotor."""
    others = [m for m in range(order) if m != rotor]
    out = []
    for t in range(stages):
        a = others[t % len(others)]
        out.append((a, others[(t + 1) % len(others)], [m for m in others if m != a]))
    return out


def even_block(idx: Column, size: int, blocks: int) -> Column:
    """Contiguous blocks of equal numbers of rows."""
    return F.floor(idx.cast("long") * blocks / size).cast("int")


def range_bounds(cells: DataFrame, mode: str, blocks: int, sample_share: float = 1.0, seed: int = 1) -> list[int]:
    """Upper bounds (exclusive) of ranges with about equally many cells, from a sample; ``blocks`` - 1 numbers for the driver."""
    rows = cells if sample_share >= 1 else cells.sample(sample_share, seed)
    shares = [k / blocks for k in range(1, blocks)]
    found = rows.agg(F.percentile_approx(mode, shares, 10_000).alias("b")).first().b
    return [int(x) + 1 for x in found or []]


def range_block(idx: Column, bounds: list[int]) -> Column:
    """Bounds are few: a chain of comparisons stays in generated code."""
    out = F.lit(0)
    for b in bounds:
        out = out + (idx >= b).cast("int")
    return out


def exact_ranges(cells: DataFrame, mode: str, blocks: int) -> DataFrame:
    """(idx, n, block): the running count of cells decides, row by row of the mode."""
    each = cells.groupBy(F.col(mode).alias("idx")).agg(F.count(F.lit(1)).alias("n"))
    running, total = running_sum(each, ["idx"], "n", "running")
    return running.withColumn("block", F.least(F.floor((F.col("running") - 1) * blocks / F.lit(float(total))), F.lit(blocks - 1)).cast("int")).drop("running")


def exact_bounds(cells: DataFrame, mode: str, blocks: int) -> list[int]:
    """Upper bounds (exclusive) of the exact ranges; a row for each block comes to the driver."""
    tops = exact_ranges(cells, mode, blocks).groupBy("block").agg(F.max("idx").alias("top")).collect()
    top = {r.block: r.top + 1 for r in tops}
    bounds, last = [], 0
    for b in range(blocks - 1):
        last = top.get(b, last)
        bounds.append(last)
    return bounds


def greedy_bounds(loads: list[int], blocks: int) -> list[int]:
    """Upper bounds (exclusive) of ranges: a range closes once it holds an even share of what is left. ``loads`` is one number a row."""
    bounds, left, held = [], sum(loads), 0
    for row, n in enumerate(loads):
        held += n
        if len(bounds) < blocks - 1 and held * (blocks - len(bounds)) >= left:
            bounds.append(row + 1)
            left, held = left - held, 0
    return bounds


def trainers(cores: int, share: float = 1.5) -> int:
    """Slots for so many cores: more trainers than cores, so that one works while another waits for its block."""
    return max(1, round(cores * share))


def block_loads(cells: DataFrame, block: Column) -> DataFrame:
    return cells.groupBy(block.alias("block")).agg(F.count(F.lit(1)).alias("cells"))


def copy_for(cells: DataFrame, anchor: int, rotor: int, sizes: list[int], slots: int, bounds: list[int] | None = None, tasks: int | None = None) -> DataFrame:
    """The observations with the slot of their anchor row and the block of their rotor row, partitioned by slot.

    ``tasks``: partitions if there are fewer of them than slots.
    """
    return dealt(placed(cells, anchor, rotor, sizes, slots, bounds), F.col("slot"), min(slots, tasks or slots)).sortWithinPartitions("slot", "rotor_block", "obs_id")


def placed(cells: DataFrame, anchor: int, rotor: int, sizes: list[int], slots: int, bounds: list[int] | None = None) -> DataFrame:
    slot = range_block(F.col(f"i{anchor}"), bounds) if bounds is not None else even_block(F.col(f"i{anchor}"), sizes[anchor], slots)
    return cells.withColumn("slot", slot).withColumn("rotor_block", even_block(F.col(f"i{rotor}"), sizes[rotor], slots))


def dealt(rows: DataFrame, number: Column, parts: int) -> DataFrame:
    """Partitioned by a number from 0 on, as evenly as the numbers are; a hash would put several small numbers into one partition."""
    return rows.repartitionById(parts, F.pmod(number, F.lit(parts)).cast("int"))


#: Observations in a row of a packed copy.
PACKED = 1 << 13
PACKED_SCHEMA = pa.schema([("slot", pa.int32()), ("rotor_block", pa.int32()), ("start", pa.int64()), ("n", pa.int64()), ("data", pa.binary())])


def packed_copy(cells: DataFrame, anchor: int, rotor: int, sizes: list[int], slots: int, bounds: list[int] | None = None, tasks: int | None = None) -> DataFrame:
    """(slot, rotor_block, start, n, data): the same copy with its waves, as bytes of ``row_kind`` from row ``start`` of a block on.

    Blocks are numbered and put in order by a task each, in files; then the bytes go to the partition of their slot, and are in no order there.
    """
    mirrors = [m for m in range(len(sizes)) if m not in (rotor, anchor)]
    columns = ["slot", "rotor_block", f"i{rotor}", f"i{anchor}", *(f"i{m}" for m in mirrors), "y", "obs_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with tempfile.TemporaryDirectory() as folder:
            sorters: dict[tuple[int, int], BlockSorter] = {}
            for table in stretches(batches, 1 << 17):
                slot, block, *rest = (table.column(c).to_numpy() for c in columns)
                key = slot.astype(np.int64) * slots + block
                for number in np.unique(key).tolist():
                    s, b = divmod(number, slots)
                    if (s, b) not in sorters:
                        os.mkdir(f"{folder}/{s}-{b}")
                        sorters[s, b] = BlockSorter(f"{folder}/{s}-{b}", len(mirrors))
                    here = np.flatnonzero(key == number)
                    i, j, *others, y, obs = (x[here] for x in rest)
                    sorters[s, b].add(i, j, others, y, obs)
            for (s, b), sorter in sorters.items():
                start = 0
                for rows in sorter.ordered():
                    for at in range(0, len(rows), PACKED):
                        part = rows[at : at + PACKED]
                        yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip((s, b, start + at, len(part), part.tobytes()), PACKED_SCHEMA, strict=True)], schema=PACKED_SCHEMA)
                    start += len(rows)

    blocks = dealt(placed(cells, anchor, rotor, sizes, slots, bounds).select(*columns), F.col("slot") * slots + F.col("rotor_block"), slots * slots)
    packed = blocks.mapInArrow(run, "slot int, rotor_block int, start long, n long, data binary")
    return dealt(packed, F.col("slot"), min(slots, tasks or slots))


def stretches(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.Table]:
    """Batches put together to about so many rows."""
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= rows:
            yield pa.Table.from_batches(held)
            held, n = [], 0
    if n:
        yield pa.Table.from_batches(held)


def with_waves(copy: DataFrame, anchor: int, rotor: int) -> DataFrame:
    """Adds the wave of each observation in its block, once for a copy; its partitions are sorted by slot, block and number, and then by wave too."""
    names = [*copy.columns, "wave"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        present, number = None, WaveNumbers()
        for batch in batches:
            place = np.stack([batch.column(c).to_numpy() for c in ("slot", "rotor_block")])
            i, j = (batch.column(f"i{m}").to_numpy() for m in (rotor, anchor))
            cut = [*np.flatnonzero(np.r_[True, (place[:, 1:] != place[:, :-1]).any(0)]).tolist(), batch.num_rows] if batch.num_rows else [0]
            waves = [np.zeros(0, np.int32)]
            for a, b in zip(cut[:-1], cut[1:], strict=True):
                if (key := tuple(place[:, a])) != present:
                    present, number = key, WaveNumbers()
                waves.append(number(i[a:b], j[a:b]))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.concatenate(waves))], names)

    found = copy.mapInArrow(run, ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in copy.schema), "wave int"]))
    return found.sortWithinPartitions("slot", "rotor_block", "wave", "obs_id")


def strata(cells: DataFrame, sizes: list[int], parts: int) -> DataFrame:
    """Adds the worker and the offsets of the other modes' parts to the first one's: cells with equal offsets and different workers share no row."""
    blocks = [even_block(F.col(f"i{m}"), n, parts) for m, n in enumerate(sizes)]
    offsets = [F.pmod(b - blocks[0], F.lit(parts)) for b in blocks[1:]]
    number = F.lit(0)
    for o in offsets:
        number = number * parts + o
    return cells.withColumn("worker", blocks[0]).withColumn("stratum", number)


def split_budget(counts: np.ndarray, budget: int) -> np.ndarray:
    """Updates for each block in proportion to its cells; the largest remainders get what rounding leaves."""
    total = counts.sum()
    if not total:
        return np.zeros_like(counts)
    exact = counts * (budget / total)
    out = np.floor(exact).astype(np.int64)
    order = np.argsort(-(exact - out), kind="stable")
    out[order[: budget - int(out.sum())]] += 1
    return out
