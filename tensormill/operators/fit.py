"""The outer loop: a fixed rotor, the anchor going around the other modes, stages that stop early, and the trace of all."""

from __future__ import annotations

import threading
import time
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.operators import algebra
from tensormill.operators.build import Tensor, choose_rotor, from_table, profile, with_obs_id
from tensormill.operators.kernel import Constraint
from tensormill.operators.layout import copy_for, greedy_bounds, packed_copy, range_bounds, split_budget, trainers, with_waves
from tensormill.operators.model import CPModel
from tensormill.operators.rotate import Outcome, Stage, average, ring, rounds, serial
from tensormill.sources.shared import checkpoint_dir, keeper


@dataclass
class ConstantStep:
    step: float

    def at(self, stage: int, rmses: list[float]) -> float:
        return self.step

    def retried(self) -> bool:
        """Whether a stage that diverged is to be done again."""
        return False


@dataclass
class RetriedStep(ConstantStep):
    """Constant until a stage diverges, or leaves a model whose error is above its error before and above that of zeros: it is undone and done again with half the step.

    A small enough step passes: at first order it lowers the error of a model that explains less than zeros do. The errors met while rows change may rise with any step.
    """

    halvings: int = 30

    def retried(self) -> bool:
        self.step, self.halvings = self.step / 2, self.halvings - 1
        return self.halvings >= 0


@dataclass
class InverseTimeStep(ConstantStep):
    decay: float = 0.05

    def at(self, stage: int, rmses: list[float]) -> float:
        return self.step / (1 + self.decay * stage)


@dataclass
class BoldDriverStep(ConstantStep):
    """Grows after a stage that lowered the error; a stage that raised it is undone and the step shrinks."""

    up: float = 1.05
    down: float = 0.5

    def at(self, stage: int, rmses: list[float]) -> float:
        step = self.step
        for a, b in zip(rmses, rmses[1:]):  # noqa: B905
            step *= self.up if b <= a else self.down
        return step


@dataclass
class FitConfig:
    rank: int = 4
    step: float | ConstantStep = 0.03
    reg: float = 0.001
    l1: float = 0.0
    #: A row's penalty counts at each of its observations, or once in all ("per_row").
    scope: str = "per_observation"
    seed: int = 0
    #: Slots, or "cores": one and a half for each core of the cluster.
    slots: int | str = 4
    max_stages: int = 10
    tol: float = 1e-4
    #: Later cycles stop a stage after this share of the first cycle's updates; None: each runs until it converges.
    fraction: float | None = 0.2
    first_cycle: str = "converge"
    max_sweeps: int = 5
    #: What the share is of: the "updates" of the first cycle's stage, or its "seconds".
    budget: str = "updates"
    #: seconds after which no further stage begins
    seconds: float | None = None
    rotor: int | str | None = None
    executor: str = "ring"
    #: Slots of the anchor: "even" numbers of rows, or ranges with about equally many cells, from a sample ("range") or all rows ("greedy").
    ranges: str = "even"
    sample_share: float = 0.1
    constraint: Constraint | None = None
    copies: str = "all_memory"
    stale_mirrors: bool = False
    center: bool = False
    init_low: float = 0.5
    init_spread: float = 1.0


@dataclass
class Trace:
    rows: list[dict] = field(default_factory=list)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(pd.DataFrame(self.rows))

    def rmse_curve(self) -> list[float]:
        return [r["rmse"] for r in self.rows]

    def is_monotone(self, slack: float = 0.0) -> bool:
        c = self.rmse_curve()
        return all(b <= a + slack for a, b in zip(c, c[1:]))  # noqa: B905

    def time_to(self, rmse: float) -> float | None:
        total = 0.0
        for r in self.rows:
            total += r["seconds"]
            if r["rmse"] <= rmse:
                return total
        return None

    def time_to_converge(self, tol: float = 1e-4) -> float | None:
        total, before = 0.0, None
        for r in self.rows:
            total += r["seconds"]
            if before is not None and before - r["rmse"] < tol:
                return total
            before = r["rmse"]
        return None


class CopyStore:
    """The copies of the observations, one for each anchor: all in memory, on disk, or only those in use.

    In the mode "prefetch" the next copy is loaded by a thread while a stage runs, and the copy of the stage goes when it ends:
    two copies at most are held, whatever the order. Packed copies of many observations lie in shared storage in each mode, as cached batches of
    bytes are objects of megabytes that a heap soon has no place for. A packed copy of ``AHEAD_ROWS`` observations or more is made while the stage before
    it runs, in each mode, as a stage needs few cores; only "prefetch" lets it go again.
    """

    MEMORY_ROWS = 8_000_000
    AHEAD_ROWS = 1_000_000

    LEVELS = {"all_memory": StorageLevel.MEMORY_AND_DISK, "prefetch": StorageLevel.MEMORY_AND_DISK, "disk": StorageLevel.DISK_ONLY}

    def __init__(self, cells: DataFrame, rotor: int, sizes: list[int], slots: int, mode: str, bounds: dict[int, list[int]] | None = None, tasks: int | None = None, packed: int | None = None):
        """``packed``: the number of observations, if copies are to hold packed ones."""
        self.spark, self.mode, self.held = cells.sparkSession, mode, {}
        self.large = packed is not None and packed > self.MEMORY_ROWS
        self.ahead = mode == "prefetch" or packed is not None and packed >= self.AHEAD_ROWS
        place = lambda make, a: make(cells, a, rotor, sizes, slots, (bounds or {}).get(a), tasks)
        self.make = (lambda a: place(packed_copy, a)) if packed is not None else lambda a: with_waves(place(copy_for, a), a, rotor)
        self.loading: threading.Thread | None = None

    def stored(self, anchor: int) -> DataFrame:
        if self.large:
            checkpoint_dir(self.spark)
            return self.make(anchor).checkpoint()
        return self.make(anchor).persist(self.LEVELS[self.mode])

    def get(self, anchor: int) -> DataFrame:
        self.wait()
        if anchor not in self.held:
            self.held[anchor] = self.stored(anchor)
        return self.held[anchor]

    def warm(self, following: int) -> None:
        """Begins to load the next stage's copy."""
        if self.ahead and following not in self.held and self.loading is None:
            self.loading = threading.Thread(target=self.load, args=(following,), daemon=True)
            self.loading.start()

    def load(self, anchor: int, patience: float = 10.0) -> None:
        # a stage that runs needs its tasks at once: it begins first
        until, tracker = time.monotonic() + patience * (self.mode != "prefetch"), self.spark.sparkContext.statusTracker()
        while time.monotonic() < until and not tracker.getActiveJobsIds():
            time.sleep(0.05)
        copy = self.stored(anchor)
        if not self.large:
            copy.count()
        self.held[anchor] = copy

    def wait(self) -> None:
        if self.loading is not None:
            self.loading.join()
            self.loading = None

    def release(self, anchor: int, following: int) -> None:
        self.wait()
        if self.mode == "prefetch" and anchor != following and anchor in self.held:
            self.held.pop(anchor).unpersist(blocking=True)

    def close(self) -> None:
        self.wait()
        for copy in self.held.values():
            copy.unpersist()


def stored_bytes(spark: SparkSession) -> int:
    """Bytes that cached frames take in memory and on disk, on all executors."""
    return sum(int(x.memSize()) + int(x.diskSize()) for x in spark.sparkContext._jsc.sc().getRDDStorageInfo())


def initial_factors(sizes: list[int], cfg: FitConfig) -> list[np.ndarray]:
    """The same integer hash as ``algebra.init_factor``."""
    out = []
    for mode, size in enumerate(sizes):
        idx, r = np.arange(size, dtype=np.int64)[:, None], np.arange(cfg.rank)[None, :]
        hashed = (idx * 7919 + r * 104729 + mode * 1299709 + cfg.seed * 15485863) % 1009
        out.append(cfg.init_low + cfg.init_spread * hashed / 1009.0)
    return out


def pick_rotor(tensor: Tensor, cfg: FitConfig) -> int:
    if isinstance(cfg.rotor, int):
        return cfg.rotor
    return int(choose_rotor(profile(tensor), cfg.slots).first().mode)


def run_stage(spark: SparkSession, copy: DataFrame, factors: list[np.ndarray], stage: Stage, executor: str) -> Outcome:
    done = serial(copy.toPandas(), factors, stage) if executor == "serial" else (average if executor == "average" else ring)(spark, copy, factors, stage)
    if not np.isfinite(done.all_squares):
        raise FloatingPointError("training diverged: a smaller step is needed")
    return done


def run_budget(spark: SparkSession, copy: DataFrame, factors: list[np.ndarray], stage: Stage, executor: str, budget: int, counts: np.ndarray, cursor: np.ndarray) -> Outcome:
    """Exactly ``budget`` updates: whole sweeps, then a part of one that goes on where the last such part ended (``cursor`` moves)."""
    whole, rest = divmod(budget, int(counts.sum()))
    done = None
    if whole:
        stage.sweeps, stage.tol = whole, None
        done = run_stage(spark, copy, factors, stage, executor)
        factors = list(factors)
        factors[stage.rotor], factors[stage.anchor] = done.rotor, done.anchor
    if rest:
        take = split_budget(counts.ravel(), rest).reshape(counts.shape)
        part = run_stage(spark, copy, factors, replace(stage, sweeps=1, tol=None, take=take, cursor=cursor.copy()), executor)
        cursor += take
        cursor %= np.maximum(counts, 1)
        if done is None:
            return part
        # the error is that of the last whole sweep
        done = replace(part, updates=done.updates + part.updates, squares=done.squares, met=done.met, sent_bytes=done.sent_bytes + part.sent_bytes, sweeps=done.sweeps, busy_seconds=done.busy_seconds + part.busy_seconds)
    return done


def continued_factors(start: CPModel, sizes: list[int], cfg: FitConfig) -> list[np.ndarray]:
    """The rows of a model, and initial ones for indices that it does not have."""
    return [np.concatenate([old, new[len(old) :]]) for old, new in zip(start.arrays, initial_factors(sizes, cfg), strict=True)]


def model_error(spark: SparkSession, cells: DataFrame, factors: list[np.ndarray]) -> float:
    """The error over all cells of a model at rest."""
    return float(algebra.rmse(cells, CPModel(spark, factors, []).factors(), factors[0].shape[1]).first().rmse)


def row_loads(cells: DataFrame, sizes: list[int]) -> list[np.ndarray]:
    """For each mode the number of cells of each row: arrays as long as the factors."""
    out = []
    for m, size in enumerate(sizes):
        counted = cells.groupBy(F.col(f"i{m}").alias("idx")).agg(F.count(F.lit(1)).alias("n")).toPandas()
        loads = np.zeros(size, np.int64)
        loads[counted["idx"]] = counted["n"]
        out.append(loads)
    return out


def row_shares(cells: DataFrame, sizes: list[int]) -> list[np.ndarray]:
    """For each mode, one over the number of cells of each row."""
    return [1.0 / np.maximum(loads, 1) for loads in row_loads(cells, sizes)]


def fit(spark: SparkSession, tensor: Tensor, cfg: FitConfig, start: CPModel | None = None, observe=None) -> CPModel:
    """Training begins with the initial factors, or goes on from those of ``start``, whose indices must still mean the same keys.

    ``observe``, if given, is called after each stage with the trace's last row and may add to it.
    """
    cells = tensor.cells
    if "obs_id" not in cells.columns:  # written once, as its plan goes back to the tables
        keep = keeper(spark)
        cells = keep(cells)
        cells = keep(with_obs_id(cells, cells.count()))
    else:
        cells = cells.persist()
    full = Tensor(cells, tensor.dictionaries)
    order, sizes, n_obs = full.order, full.sizes(), cells.count()
    if not n_obs:
        raise ValueError("there are no observations to fit")
    mean = (float(cells.groupBy().avg("y").first()[0]) if start is None else start.mean) if cfg.center else 0.0
    if cfg.center:
        cells = cells.withColumn("y", cells.y - mean)
    turning = cfg.rotor == "cycle"
    rotor = 0 if turning else pick_rotor(full, cfg)
    cores = spark.sparkContext.defaultParallelism
    slots = max(1, min(trainers(cores) if cfg.slots == "cores" else cfg.slots, *sizes))
    bounds = None
    if cfg.ranges == "range":  # of few cells a share is no sample
        share = cfg.sample_share if n_obs * cfg.sample_share >= 10_000 else 1.0
        bounds = {m: range_bounds(cells, f"i{m}", slots, share) for m in range(order)}
    elif cfg.ranges == "greedy":
        bounds = {m: greedy_bounds(loads.tolist(), slots) for m, loads in enumerate(row_loads(cells, sizes))}
    stores: dict[int, CopyStore] = {}

    def store_of(rotor: int) -> CopyStore:
        if rotor not in stores:
            stores[rotor] = CopyStore(cells, rotor, sizes, slots, cfg.copies, bounds, cores, n_obs if cfg.executor == "ring" else None)
        return stores[rotor]

    policy = replace(cfg.step) if isinstance(cfg.step, ConstantStep) else ConstantStep(cfg.step)
    factors, trace = initial_factors(sizes, cfg) if start is None else continued_factors(start, sizes, cfg), Trace()
    checked = isinstance(policy, RetriedStep)
    if checked:
        zeros, error = float(cells.agg(F.sqrt(F.avg(cells.y * cells.y))).first()[0]), model_error(spark, cells, factors)
    published = [f.copy() for f in factors] if cfg.stale_mirrors else factors
    shares = row_shares(cells, sizes) if cfg.scope == "per_row" else None
    # what a stage keeps between cycles belongs to its pair of roles
    first: dict[tuple[int, int], tuple[int, float]] = {}
    counts: dict[tuple[int, int], np.ndarray] = {}
    cursors: dict[tuple[int, int], np.ndarray] = {}
    began = time.monotonic()
    per_cycle = order if turning else max(order - 1, 1)
    before = None
    for t in range(cfg.max_stages):
        if cfg.seconds is not None and time.monotonic() - began > cfg.seconds:
            break
        cycle, place = divmod(t, per_cycle)
        if turning:
            rotor = place
        store_of(rotor)
        others = [m for m in range(order) if m != rotor]
        # with a turning rotor every mode is the anchor once a cycle too
        at = others.index((rotor + 1) % order) if turning else place
        anchor, following = others[at], others[(at + 1) % len(others)]
        mirrors = [m for m in others if m != anchor]
        copy, roles = stores[rotor].get(anchor), (rotor, anchor)
        if t + 1 < cfg.max_stages:
            if not turning:
                stores[rotor].warm(following)
            elif n_obs >= CopyStore.AHEAD_ROWS and cfg.executor == "ring":
                store_of((place + 1) % order).warm((place + 2) % order)
        stage = Stage(rotor, anchor, mirrors, sizes, slots, cfg.rank, policy.at(t, trace.rmse_curve()), cfg.reg, cfg.constraint, l1=cfg.l1, shares=shares)
        read = [published[m] if cfg.stale_mirrors and m in mirrors else factors[m] for m in range(order)]
        stage_began = time.monotonic()
        if cycle == 0 or cfg.fraction is None:
            if cfg.first_cycle == "converge" or cfg.fraction is None and cycle:
                stage.sweeps, stage.tol = cfg.max_sweeps, cfg.tol
            run = lambda stage: run_stage(spark, copy, read, stage, cfg.executor)  # noqa: E731, B023
        elif cfg.budget == "seconds":
            stage.sweeps, stage.seconds = cfg.max_sweeps, cfg.fraction * first[roles][1]
            run = lambda stage: run_stage(spark, copy, read, stage, cfg.executor)  # noqa: E731, B023
        else:
            if roles not in counts:
                counts[roles], cursors[roles] = (np.zeros((slots, slots), np.int64) for _ in range(2))
                for r in copy.groupBy("slot", "rotor_block").agg(F.sum("n") if "n" in copy.columns else F.count(F.lit(1))).collect():  # slots squared rows
                    counts[roles][r[0], r[1]] = r[2]
            run = lambda stage: run_budget(spark, copy, read, stage, cfg.executor, max(1, int(cfg.fraction * first[roles][0])), counts[roles], cursors[roles])  # noqa: E731, B023
        while True:
            try:
                done = run(replace(stage))
                if checked:
                    now = model_error(spark, cells, [{rotor: done.rotor, anchor: done.anchor}.get(m, factors[m]) for m in range(order)])
                    if not now <= max(zeros, error) * (1 + 1e-9):
                        raise FloatingPointError("the error exceeds that of before and that of a model of zeros: a smaller step is needed")
                    error = now
                break
            except FloatingPointError:
                if not policy.retried():
                    raise
                stage.step = policy.at(t, trace.rmse_curve())
        seconds = time.monotonic() - stage_began
        published = [f.copy() for f in factors] if cfg.stale_mirrors else published
        squares, met = (done.all_squares, done.updates) if stage.seconds is not None else (done.squares, done.met)
        rmse = float(np.sqrt(squares / max(met, 1)))
        worse = isinstance(policy, BoldDriverStep) and bool(trace.rows) and rmse > trace.rows[-1]["rmse"]
        if not worse:
            factors[rotor], factors[anchor] = done.rotor, done.anchor
        first.setdefault(roles, (done.updates, seconds))
        trace.rows.append({"cycle": cycle, "stage": place, "anchor": anchor, "rotor": rotor, "updates": int(done.updates), "rmse": rmse, "seconds": seconds, "sent_bytes": int(done.sent_bytes), "published_bytes": int(factors[anchor].nbytes), "busy_seconds": float(done.busy_seconds), "slots": slots})
        if observe is not None:
            observe(trace.rows[-1])
        if not turning:
            stores[rotor].release(anchor, following)
        if place == per_cycle - 1:
            if before is not None and abs(before - rmse) < cfg.tol:
                break
            before = rmse
    for store in stores.values():
        store.close()
    cells.unpersist()
    return CPModel(spark, factors, tensor.dictionaries, trace, mean)


def fit_rounds(spark: SparkSession, tensor: Tensor, factors: list[DataFrame], cfg: FitConfig, keep) -> tuple[list[DataFrame], Trace]:
    """The loop with factors as frames of any size, a sweep a stage; each stage's frames are in shared storage, so the lineage stays short."""
    cells = keep(with_obs_id(tensor.cells))
    sizes = Tensor(cells).sizes()
    order = len(sizes)
    rotor = pick_rotor(Tensor(cells), cfg)
    others = [m for m in range(order) if m != rotor]
    copies = {a: keep(with_waves(copy_for(cells, a, rotor, sizes, cfg.slots), a, rotor)) for a in others}
    trace = Trace()
    step = cfg.step if isinstance(cfg.step, float) else cfg.step.step
    for t in range(cfg.max_stages):
        anchor = others[t % len(others)]
        stage = Stage(rotor, anchor, [m for m in others if m != anchor], sizes, cfg.slots, cfg.rank, step, cfg.reg, cfg.constraint)
        start = time.monotonic()
        factors, updates, squares, jobs = rounds(spark, copies[anchor], factors, stage, keep)
        if not np.isfinite(squares):
            raise FloatingPointError("training diverged: a smaller step is needed")
        trace.rows.append({"cycle": t // len(others), "stage": t % len(others), "anchor": anchor, "rotor": rotor, "updates": int(updates), "rmse": float(np.sqrt(squares / max(updates, 1))), "seconds": time.monotonic() - start, "barriers": jobs})
    return factors, trace


def train(spark: SparkSession, table: DataFrame, columns: list, measure=None, **settings) -> CPModel:
    """From columns of a table to a model."""
    modes = [F.col(c) if isinstance(c, str) else c for c in columns]
    value = F.col(measure) if isinstance(measure, str) else measure
    return fit(spark, from_table(table, modes, value), FitConfig(**settings))
