"""The kernel, waves, budgets, constraints and executors."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from tensormill.operators import costs
from tensormill.operators.build import Tensor
from tensormill.operators.fit import BoldDriverStep, CopyStore, FitConfig, InverseTimeStep, fit, fit_rounds
from tensormill.operators.kernel import Constraint, non_negative, step_pair, wave_numbers
from tensormill.operators.layout import copy_for, greedy_bounds, packed_copy, role_schedule, split_budget, trainers, with_waves
from tensormill.operators.model import CPModel
from tensormill.operators.rotate import block_range


def planted(spark, shape=(18, 14, 9), n=900, seed=3):
    rng = np.random.default_rng(seed)
    index = np.unique(np.stack([rng.integers(0, s, n) for s in shape], 1), axis=0)
    factors = [rng.random((s, 2)) + 0.5 for s in shape]
    y = np.prod([f[index[:, m]] for m, f in enumerate(factors)], 0).sum(1)
    frame = pd.DataFrame({**{f"i{m}": index[:, m].astype("int32") for m in range(len(shape))}, "y": y})
    frame["obs_id"] = np.arange(len(frame))
    return Tensor(spark.createDataFrame(frame)), frame


def test_two_mode_step_by_hand():
    u, v, z = np.array([[1.0, 2.0]]), np.array([[3.0, 1.0]]), np.array([[1.0, 0.5]])
    a, b, e = step_pair(u, v, z, np.array([5.0]), 0.1, 0.5)
    assert np.allclose(a, [[1.25, 1.95]]) and np.allclose(b, [[2.95, 1.05]]) and e[0] == -1
    a, b, _ = step_pair(u, v, z, np.array([-20.0]), 0.1, 0.5)
    assert np.allclose(non_negative().project(a), [[0, 0.7]]) and np.allclose(non_negative().project(b), [[0.45, 0]])
    assert np.allclose(Constraint(max_norm=1.0).project(np.array([[3.0, 4.0]])), [[0.6, 0.8]])


def test_step_is_the_gradient():
    rng = np.random.default_rng(1)
    u, v, z, y, reg = rng.random((1, 3)), rng.random((1, 3)), rng.random((1, 3)), 0.7, 0.2
    loss = lambda a: 0.5 * ((a * v * z).sum() - y) ** 2 + 0.5 * reg * (a * a).sum()
    moved, _, _ = step_pair(u, v, z, np.array([y]), 1.0, reg)
    for r in range(3):
        d = np.zeros((1, 3))
        d[0, r] = 1e-6
        assert abs((loss(u + d) - loss(u - d)) / 2e-6 - (u - moved)[0, r]) < 1e-6


def test_waves_share_no_row_and_keep_all():
    rng = np.random.default_rng(2)
    rotor, anchor = rng.integers(0, 7, 200), rng.integers(0, 9, 200)
    waves = wave_numbers(rotor, anchor)
    for w in range(waves.max() + 1):
        here = waves == w
        assert here.any() and len(set(rotor[here])) == here.sum() == len(set(anchor[here]))


def test_budget_split_and_blocks():
    counts = np.array([5, 0, 7, 11])
    for budget in (1, 4, 10, 23):
        assert split_budget(counts, budget).sum() == budget
    for size, slots in ((10, 3), (7, 7), (100, 8)):
        rows = [i for b in range(slots) for i in range(*block_range(size, slots, b))]
        assert rows == list(range(size))
        assert all(i * slots // size == b for b in range(slots) for i in range(*block_range(size, slots, b)))


def test_roles():
    assert role_schedule(3, 0, 4) == [(1, 2, [2]), (2, 1, [1]), (1, 2, [2]), (2, 1, [1])]
    assert all(0 not in (a, *m) for a, _, m in role_schedule(5, 0, 9))


def test_executors_agree_and_learn(spark):
    tensor, _ = planted(spark)
    cfg = {"rank": 3, "slots": 3, "max_stages": 5, "max_sweeps": 2, "rotor": 0, "step": 0.05}
    ring, serial = (fit(spark, tensor, FitConfig(executor=x, **cfg)) for x in ("ring", "serial"))
    assert all(np.array_equal(a, b) for a, b in zip(ring.arrays, serial.arrays, strict=True))
    assert ring.trace.rmse_curve()[-1] < ring.trace.rmse_curve()[0]
    assert [r["updates"] for r in ring.trace.rows] == [r["updates"] for r in serial.trace.rows]


def test_rounds_equal_the_serial_order(spark, tmp_path):
    from tensormill.operators.algebra import init_factor
    from tensormill.sources.shared import keeper

    tensor, frame = planted(spark)
    cells = Tensor(tensor.cells.drop("obs_id"))
    sizes = [int(frame[f"i{m}"].max()) + 1 for m in range(3)]
    cfg = FitConfig(rank=2, slots=2, max_stages=2, rotor=0, step=0.05, first_cycle="one_sweep")
    found, trace = fit_rounds(spark, cells, [init_factor(spark, n, 2, m) for m, n in enumerate(sizes)], cfg, keeper(spark))
    serial = fit(spark, cells, FitConfig(**{**cfg.__dict__, "executor": "serial"}))
    for f, a in zip(found, serial.arrays, strict=True):
        rows = np.array([r.vec for r in f.orderBy("idx").collect()])
        assert np.allclose(rows, a, atol=1e-12)
    assert np.allclose([r["rmse"] for r in trace.rows], serial.trace.rmse_curve())
    # a model of frames is queried, saved and loaded without its factors on the driver
    model = CPModel(spark, found, [])
    assert model.rank == 2 and model.order == 3
    model.save(str(tmp_path / "frames"))
    again = CPModel.load(spark, str(tmp_path / "frames"))
    guess = lambda m: {(r.i0, r.i1, r.i2): r.y_hat for r in m.predict(cells.cells).collect()}
    assert guess(again) == guess(model)
    assert all(np.allclose(a, b, atol=1e-12) for a, b in zip(again.arrays, serial.arrays, strict=True))


def test_matrix_nonnegative_and_divergence(spark):
    tensor, _ = planted(spark, (12, 10))
    model = fit(spark, tensor, FitConfig(rank=2, slots=2, max_stages=3, executor="serial", rotor=0, constraint=non_negative()))
    assert all((a >= 0).all() for a in model.arrays)
    with pytest.raises(FloatingPointError), np.errstate(all="ignore"):
        fit(spark, tensor, FitConfig(rank=2, slots=2, max_stages=30, executor="serial", rotor=0, step=5.0, max_sweeps=40))


def test_model_calls(spark, tmp_path):
    from tensormill.operators.fit import train

    rows = [(f"user{u}", f"item{i}", f"place{p}", float(1 + (u + i + p) % 5)) for u in range(6) for i in range(5) for p in range(3)]
    frame = spark.createDataFrame(rows, "user string, item string, place string, stars double")
    model = train(spark, frame, ["user", "item", "place"], "stars", rank=2, slots=2, max_stages=2, executor="serial", rotor=0)
    assert model.similar("item2", 1, 3).count() == 3
    best = model.recommend(("user1", "*", "place0"), 2).collect()
    assert [r["rank"] for r in best] == [1, 2] and best[0].key.startswith("item")
    model.save(str(tmp_path / "m"))
    again = CPModel.load(spark, str(tmp_path / "m"))
    assert all(np.array_equal(a, b) for a, b in zip(model.arrays, again.arrays, strict=True))
    cold = again.predict(spark.createDataFrame([(0, 0, 0), (99, 0, 0)], "i0 int, i1 int, i2 int"), "null")
    assert cold.filter(F.col("y_hat").isNull()).count() == 1


def test_costs():
    assert costs.barriers("strata", 3, 4) == 16 and costs.barriers("ring", 3, 4) == 2
    assert costs.gap_bound(3, 100, 1e6) > costs.gap_bound(3, 100, 1e7)
    assert costs.regime(100480507, 2182, 10, 18) == "cpu"
    assert costs.rotate(2182, 10, 18) == 10 * 18 * 2182


def test_waves_are_those_of_taking_the_first_of_every_row():
    rng = np.random.default_rng(6)
    rotor, anchor = rng.integers(0, 5, 120), rng.integers(0, 8, 120)
    waves, left, turn = wave_numbers(rotor, anchor), list(range(120)), 0
    while left:
        now = [x for k, x in enumerate(left) if all(rotor[y] != rotor[x] and anchor[y] != anchor[x] for y in left[:k])]
        assert (waves[now] == turn).all()
        left, turn = [x for x in left if x not in now], turn + 1


def test_a_copy_holds_the_waves_of_each_block(spark):
    tensor, _ = planted(spark)
    sizes = tensor.sizes()
    frame = with_waves(copy_for(tensor.cells, 1, 0, sizes, 3), 1, 0).toPandas()
    for _, part in frame.groupby(["slot", "rotor_block"]):
        part = part.sort_values("obs_id")
        assert (part["wave"].to_numpy() == wave_numbers(part["i0"].to_numpy(), part["i1"].to_numpy())).all()


def test_budgets_are_exact_and_go_on_where_they_ended(spark):
    tensor, frame = planted(spark)
    n = len(frame)
    for share in (0.3, 1.0, 2.5):
        cfg = {"rank": 2, "slots": 2, "max_stages": 6, "rotor": 0, "first_cycle": "one_sweep", "fraction": share, "tol": -1e9}
        ring, serial = (fit(spark, tensor, FitConfig(executor=x, **cfg)) for x in ("ring", "serial"))
        assert [r["updates"] for r in ring.trace.rows] == [n, n, *[int(share * n)] * 4]
        assert all(np.array_equal(a, b) for a, b in zip(ring.arrays, serial.arrays, strict=True))


def test_time_budget_ends_stages_sooner(spark):
    tensor, frame = planted(spark)
    cfg = FitConfig(rank=2, slots=2, max_stages=4, rotor=0, executor="serial", first_cycle="one_sweep", budget="seconds", fraction=1e-9, max_sweeps=3)
    assert [r["updates"] for r in fit(spark, tensor, cfg).trace.rows][2:] == [0, 0]


def test_a_turning_rotor_has_as_many_stages_a_cycle_as_modes(spark):
    tensor, frame = planted(spark)
    cfg = {"rank": 2, "slots": 2, "max_stages": 7, "rotor": "cycle", "first_cycle": "one_sweep", "fraction": 0.5, "tol": -1e9}
    trace = fit(spark, tensor, FitConfig(**cfg)).trace.rows
    assert [(r["cycle"], r["rotor"], r["anchor"]) for r in trace] == [(t // 3, t % 3, (t + 1) % 3) for t in range(7)]
    assert [r["updates"] for r in trace] == [len(frame)] * 3 + [len(frame) // 2] * 4


def test_penalties_by_row_and_of_absolute_values(spark):
    tensor, frame = planted(spark)
    base = {"rank": 2, "slots": 2, "max_stages": 2, "rotor": 0, "executor": "serial", "first_cycle": "one_sweep", "reg": 2.0, "step": 0.02}
    size = lambda **more: sum(np.abs(a).sum() for a in fit(spark, tensor, FitConfig(**base, **more)).arrays)
    assert size() < size(scope="per_row")
    assert size(l1=1.0) < size()
    u, v, _ = step_pair(np.array([[1.0]]), np.array([[2.0]]), np.array([[1.0]]), np.array([2.0]), 0.1, 0.5, 0.25, 0.3)
    assert np.allclose(u, 1 - 0.1 * (0.5 + 0.3)) and np.allclose(v, 2 - 0.1 * (0.5 + 0.3))


def test_bold_driver_takes_back_a_stage_that_raised_the_error(spark):
    tensor, _ = planted(spark)
    cfg = {"rank": 2, "slots": 2, "rotor": 0, "executor": "serial", "first_cycle": "one_sweep", "fraction": 1.0, "tol": -1e9}
    with np.errstate(all="ignore"):
        trace = fit(spark, tensor, FitConfig(step=BoldDriverStep(0.1), max_stages=12, **cfg)).trace
    best = min(trace.rmse_curve())
    assert trace.rmse_curve()[-1] <= trace.rmse_curve()[0] and np.isfinite(best)
    slower = fit(spark, tensor, FitConfig(step=InverseTimeStep(0.05, 1.0), max_stages=4, **cfg)).trace.rmse_curve()
    assert slower[-1] < slower[0]


def test_copies_are_loaded_ahead_and_released(spark):
    tensor, _ = planted(spark, (10, 9, 8, 7), 600)
    held = {}
    for mode in ("all_memory", "prefetch", "disk"):
        store, most = CopyStore(tensor.cells, 0, [10, 9, 8, 7], 2, mode), 0
        for t in range(6):
            store.get(t % 3 + 1).count()
            store.warm((t + 1) % 3 + 1)
            store.wait()
            most = max(most, len(store.held))
            store.release(t % 3 + 1, (t + 1) % 3 + 1)
        held[mode] = most
        store.close()
    assert held == {"all_memory": 3, "prefetch": 2, "disk": 3}
    same = [fit(spark, tensor, FitConfig(rank=2, slots=2, rotor=0, max_stages=4, first_cycle="one_sweep", copies=m)).arrays for m in ("all_memory", "prefetch")]
    assert all(np.array_equal(a, b) for a, b in zip(*same, strict=True))


def test_more_slots_than_tasks(spark):
    assert trainers(8) == 12
    tensor, _ = planted(spark)
    cfg = {"rank": 2, "rotor": 0, "max_stages": 2, "first_cycle": "one_sweep"}
    many, serial = fit(spark, tensor, FitConfig(slots=6, **cfg)), fit(spark, tensor, FitConfig(slots=6, executor="serial", **cfg))
    assert all(np.array_equal(a, b) for a, b in zip(many.arrays, serial.arrays, strict=True))


def test_greedy_bounds():
    assert greedy_bounds([5, 1, 1, 1, 1, 1], 2) == [1]
    assert greedy_bounds([1] * 8, 4) == [2, 4, 6]


def test_averaging_lowers_the_error(spark):
    tensor, _ = planted(spark)
    curve = fit(spark, tensor, FitConfig(rank=2, slots=2, rotor=0, max_stages=4, executor="average", first_cycle="one_sweep", fraction=None, step=0.05)).trace.rmse_curve()
    assert curve[-1] < curve[0]


def test_ranges_balance_a_skewed_anchor_and_train_alike(spark):
    rng = np.random.default_rng(11)
    index = np.unique(np.stack([rng.integers(0, 6, 900), (rng.random(900) ** 3 * 40).astype(int), rng.integers(0, 5, 900)], 1), axis=0)
    frame = pd.DataFrame({**{f"i{m}": index[:, m].astype("int32") for m in range(3)}, "y": 1.0 + index.sum(1) % 4})
    tensor = Tensor(spark.createDataFrame(frame))
    for kind in ("range", "greedy"):
        cfg = {"rank": 2, "slots": 3, "rotor": 0, "max_stages": 2, "first_cycle": "one_sweep", "ranges": kind}
        ring, serial = (fit(spark, tensor, FitConfig(executor=x, **cfg)) for x in ("ring", "serial"))
        assert all(np.array_equal(a, b) for a, b in zip(ring.arrays, serial.arrays, strict=True))
    loads = np.bincount(frame["i1"], minlength=40)
    parts = [p.sum() for p in np.split(loads, greedy_bounds(loads.tolist(), 3))]
    assert max(parts) < 1.35 * loads.sum() / 3 < np.split(loads, [14, 27])[0].sum()


def test_a_server_with_delay_reads_old_rows(spark):
    from tensormill.operators import baselines
    from tensormill.operators.algebra import init_factor
    from tensormill.sources.shared import keeper

    tensor, frame = planted(spark, (6, 5, 4), 80)
    start = {m: init_factor(spark, n, 2, m) for m, n in enumerate((6, 5, 4))}
    rows = lambda f: {m: {r.idx: np.array(r.vec) for r in x.collect()} for m, x in f.items()}
    found = {d: baselines.param_server_round(tensor.cells, start, 2, 0.01, 0.1, 2, d, keeper(spark)) for d in (0, 1)}
    f0 = rows(start)

    def moves(part, read, held):
        out = {m: {i: held[m][i].copy() for i in held[m]} for m in held}
        for r in frame[frame["obs_id"] % 2 == part].itertuples():
            at = (r.i0, r.i1, r.i2)
            v = [read[m][at[m]] for m in range(3)]
            e = np.prod(v, 0).sum() - r.y
            for m in range(3):
                out[m][at[m]] -= 0.01 * (e * np.prod([v[k] for k in range(3) if k != m], 0) + 0.1 * held[m][at[m]])
        return out

    first = moves(0, f0, f0)
    for delay, read in ((0, first), (1, f0)):
        want, got = moves(1, read, first), rows(found[delay][0])
        assert all(np.allclose(want[m][i], got[m][i]) for m in want for i in want[m])
    assert found[0][1] == found[1][1] == 2 * sum(frame[frame["obs_id"] % 2 == p][f"i{m}"].nunique() for p in (0, 1) for m in range(3))


@pytest.mark.parametrize("constraint", [None, non_negative()])
def test_narrow_waves_and_stored_blocks_equal_wide_ones(tmp_path, monkeypatch, constraint):
    from tensormill.operators import kernel

    rng = np.random.default_rng(11)
    rotor, anchor, mirror, n = rng.random((3, 4)), rng.random((50, 4)), rng.random((7, 4)), 900
    i, j, m, y = rng.integers(0, 3, n), rng.integers(0, 50, n), rng.integers(0, 7, n), rng.random(n) - 0.5
    waves = wave_numbers(i, j)
    o = np.lexsort((np.arange(n), waves))
    whole, stored = kernel.Block(i[o], j[o], [m[o]], y[o], waves[o]), kernel.StoredBlock(str(tmp_path / "block"), 1)
    for a in range(0, n, 130):
        stored.append(i[o][a : a + 130], j[o][a : a + 130], [m[o][a : a + 130]], y[o][a : a + 130], waves[o][a : a + 130])
    found = []
    for block, narrow, stretch in ((whole, 0, n), (whole, n, n), (stored, 0, 100), (stored, n, 100)):
        monkeypatch.setattr(kernel, "NARROW", narrow)
        monkeypatch.setattr(kernel, "STRETCH", stretch)
        u, v = rotor.copy(), anchor.copy()
        sums = [kernel.sweep_block(u, v, [mirror], block, 0.05, 0.01, constraint, cursor, take) for cursor, take in ((0, None), (870, 300))]
        assert [k for k, _ in sums] == [n, 300]
        found.append((u, v, sums))
    for u, v, sums in found[1:]:
        assert np.array_equal(u, found[0][0]) and np.array_equal(v, found[0][1]) and np.allclose(sums, found[0][2])


def test_a_stage_that_diverged_is_done_again_with_half_the_step(spark):
    from tensormill.operators.fit import RetriedStep

    tensor, frame = planted(spark, (12, 10))
    cfg = {"rank": 2, "slots": 2, "max_stages": 3, "executor": "serial", "rotor": 0, "first_cycle": "one_sweep", "fraction": 1.0}
    with np.errstate(all="ignore"):
        found = fit(spark, tensor, FitConfig(step=RetriedStep(5.0), **cfg))
    assert len(found.trace.rows) == 3 and max(found.trace.rmse_curve()) <= np.sqrt((frame["y"] ** 2).mean())
    steady, retried = (fit(spark, tensor, FitConfig(step=x, **cfg)) for x in (0.05, RetriedStep(0.05)))
    assert all(np.array_equal(a, b) for a, b in zip(steady.arrays, retried.arrays, strict=True))


def test_a_first_model_worse_than_zeros_is_trained(spark):
    from tensormill.operators.fit import RetriedStep, initial_factors, model_error

    rng = np.random.default_rng(4)
    frame = pd.DataFrame([(i, j, 0, float(rng.normal())) for i in range(40) for j in rng.choice(30, 6, replace=False)], columns=["i0", "i1", "i2", "y"]).astype({"i0": "int32", "i1": "int32", "i2": "int32"})
    tensor = Tensor(spark.createDataFrame(frame))
    zeros = float(np.sqrt((frame["y"] ** 2).mean()))
    for step in (0.002, 5.0):
        cfg = FitConfig(rank=2, slots=2, max_stages=4, executor="serial", rotor=0, first_cycle="one_sweep", fraction=1.0, init_low=-0.5, step=RetriedStep(step))
        first = model_error(spark, tensor.cells, initial_factors(tensor.sizes(), cfg))
        with np.errstate(all="ignore"):
            found = fit(spark, tensor, cfg)
        assert zeros < first and len(found.trace.rows) == 4 and model_error(spark, tensor.cells, found.arrays) < first


def test_slots_of_a_copy_lie_in_partitions_of_their_own(spark):
    tensor, frame = planted(spark)
    sizes = tensor.sizes()
    for slots in (2, 3, 4):
        copies = copy_for(tensor.cells, 1, 0, sizes, slots), packed_copy(tensor.cells, 1, 0, sizes, slots)
        for copy in copies:
            found = copy.withColumn("part", F.spark_partition_id()).groupBy("slot").agg(F.collect_set("part").alias("parts")).collect()
            assert len(found) == slots and sorted(p for r in found for p in r.parts) == list(range(slots))


def test_a_packed_copy_holds_the_rows_in_the_order_of_their_waves(spark, monkeypatch, tmp_path):
    from tensormill.operators.kernel import BlockSorter, row_kind

    tensor, frame = planted(spark)
    sizes = tensor.sizes()
    packed = packed_copy(tensor.cells, 1, 0, sizes, 3).orderBy("slot", "rotor_block", "start").collect()
    plain = with_waves(copy_for(tensor.cells, 1, 0, sizes, 3), 1, 0).orderBy("slot", "rotor_block", "wave", "obs_id").toPandas()
    rows = np.concatenate([np.frombuffer(r.data, row_kind(1)) for r in packed])
    assert sum(r.n for r in packed) == len(rows) == len(frame)
    for name, column in zip(rows.dtype.names, ("i0", "i1", "i2", "y", "wave"), strict=True):
        assert np.array_equal(rows[name], plain[column])
    # the same in small parts that come in any order
    monkeypatch.setattr(BlockSorter, "PART", 50)
    sorter, shuffled = BlockSorter(str(tmp_path), 1), frame.sample(frac=1.0, random_state=1)
    for a in range(0, len(frame), 170):
        part = shuffled.iloc[a : a + 170]
        sorter.add(part["i0"].to_numpy(), part["i1"].to_numpy(), [part["i2"].to_numpy()], part["y"].to_numpy(), part["obs_id"].to_numpy())
    found, waves = np.concatenate(list(sorter.ordered())), wave_numbers(frame["i0"].to_numpy(), frame["i1"].to_numpy())
    order = np.lexsort((frame["obs_id"], waves))
    assert np.array_equal(found["wave"], waves[order]) and np.array_equal(found["y"], frame["y"].to_numpy()[order])


def test_steps_one_after_the_other_equal_steps_on_rows():
    from tensormill.operators.baselines import sgd_pass, steps_of

    rng = np.random.default_rng(4)
    for order, rank in ((2, 2), (3, 3), (4, 1)):
        sizes, n = [7, 5, 6, 3][:order], 200
        cells = pd.DataFrame({**{f"i{m}": rng.integers(0, s, n) for m, s in enumerate(sizes)}, "y": rng.random(n)})
        factors = [rng.random((s + 1, rank)) for s in sizes]
        found = [f.copy() for f in factors]
        sgd_pass(cells, found, 0.05, 0.01)
        for r in cells.itertuples():
            rows = [f[r[m + 1]].copy() for m, f in enumerate(factors)]
            e = np.prod(rows, 0).sum() - r.y
            for m, f in enumerate(factors):
                f[r[m + 1]] = rows[m] - 0.05 * (e * np.prod([x for k, x in enumerate(rows) if k != m], 0) + 0.01 * rows[m])
        assert all(np.array_equal(a, b) for a, b in zip(found, factors, strict=True))
        assert steps_of(order, rank) is steps_of(order, rank)


def test_large_copies_lie_in_shared_storage_and_train_the_same(spark, monkeypatch):
    tensor, _ = planted(spark)
    cfg = {"rank": 2, "slots": 2, "rotor": 0, "max_stages": 4}
    small = fit(spark, tensor, FitConfig(**cfg))
    monkeypatch.setattr(CopyStore, "MEMORY_ROWS", 10)
    for mode in ("all_memory", "prefetch"):
        large = fit(spark, tensor, FitConfig(copies=mode, **cfg))
        assert all(np.array_equal(a, b) for a, b in zip(small.arrays, large.arrays, strict=True))
    rows = large.factor(1).orderBy("idx").collect()
    assert [r.idx for r in rows] == list(range(14)) and np.array_equal([r.vec for r in rows], large.arrays[1])


def test_the_next_large_copy_is_made_during_a_stage_and_training_is_the_same(spark, monkeypatch):
    tensor, _ = planted(spark)
    settings = [{"rank": 2, "slots": 2, "rotor": r, "max_stages": 4} for r in (0, "cycle")]
    plain = [fit(spark, tensor, FitConfig(**s)) for s in settings]
    monkeypatch.setattr(CopyStore, "AHEAD_ROWS", 1)
    loaded, load = [], CopyStore.load
    monkeypatch.setattr(CopyStore, "load", lambda self, anchor: (load(self, anchor, 0.0), loaded.append(anchor)))
    for s, model, anchors in zip(settings, plain, ([2], [2, 0]), strict=True):
        for most in (8_000_000, 10):
            monkeypatch.setattr(CopyStore, "MEMORY_ROWS", most)
            loaded.clear()
            ahead = fit(spark, tensor, FitConfig(**s))
            assert loaded == anchors
            assert all(np.array_equal(a, b) for a, b in zip(model.arrays, ahead.arrays, strict=True))


def test_strata_without_cells_change_nothing(spark):
    from tensormill.operators.baselines import sgd_pass, stratified_sgd
    from tensormill.operators.layout import strata

    frame = pd.DataFrame({"i0": [0, 1, 2, 3], "i1": [0, 1, 2, 3], "y": [1.0, 2.0, 3.0, 4.0], "obs_id": range(4)}).astype({"i0": "int32", "i1": "int32"})
    factors = [np.full((4, 2), 0.5 + m) for m in range(2)]
    found, barriers = stratified_sgd(spark, strata(spark.createDataFrame(frame), [4, 4], 2), factors, 2, 0.1, 0.01)
    sgd_pass(frame, factors, 0.1, 0.01)
    assert barriers == 2 and all(np.array_equal(a, b) for a, b in zip(found, factors, strict=True))


def test_strata_are_trained_batch_by_batch(spark, monkeypatch):
    from tensormill.operators.baselines import sgd_pass, stratified_sgd
    from tensormill.operators.layout import strata
    from tensormill.plans.workloads import as_array

    tensor, frame = planted(spark)
    sizes = tensor.sizes()
    start = [np.random.default_rng(m).random((n, 3)) for m, n in enumerate(sizes)]
    placed = strata(tensor.cells, sizes, 2)
    expected, cells = [f.copy() for f in start], placed.toPandas()
    for stratum in range(4):
        for _, part in cells[cells["stratum"] == stratum].sort_values("obs_id").groupby("worker"):
            sgd_pass(part, expected, 0.1, 0.01)
    monkeypatch.setattr(type(placed), "toPandas", None)  # neither cells nor factors become an object a row
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 5)
    try:
        found, _ = stratified_sgd(spark, placed, start, 2, 0.1, 0.01)
        arrays = [as_array(CPModel(spark, found, []).factor(m), n, 3) for m, n in enumerate(sizes)]
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    for a, b, c, d in zip(found, expected, arrays, start, strict=True):
        assert np.array_equal(a, b) and np.array_equal(a, c) and not np.array_equal(a, d)


def test_an_array_becomes_a_frame_without_rows_on_the_driver(spark):
    from tensormill.operators.model import spread_rows

    array = np.tile(np.array([[0.1, 0.2, 0.3]]), (3000, 1)) + np.arange(3000)[:, None]
    local, spread = CPModel(spark, [array], []).factor(0), spread_rows(spark, array)
    assert "LocalTableScan" not in spread._jdf.queryExecution().toString() and spread.schema == local.schema
    assert np.array_equal(np.array([r.vec for r in spread.orderBy("idx").collect()]), array)


def test_a_large_table_is_written_once_and_gives_the_same_tensor(spark, monkeypatch):
    from tensormill.operators import build

    table = spark.range(500).select((F.col("id") * 7 % 40).alias("a"), F.concat(F.lit("k"), F.col("id") % 11).alias("b"), (F.col("id") % 5).alias("y"))
    make = lambda: build.from_table(table, [F.col("a"), F.col("b")], F.col("y"))
    sorted_rows = lambda t: [sorted(map(tuple, x.collect())) for x in (t.cells, *t.dictionaries)]
    plain = sorted_rows(make())
    monkeypatch.setattr(build, "WRITTEN_BYTES", 0)
    monkeypatch.setattr(build, "WINDOW_KEYS", 1)
    written = make()
    assert sorted_rows(written) == plain and written.cells.inputFiles()
