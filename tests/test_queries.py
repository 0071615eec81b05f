"""Registered queries against their SQL, and baselines against dense algebra."""

import os

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from tensormill.operators import baselines
from tensormill.operators.algebra import integer_factor
from tensormill.oracles import oracle_sql
from tensormill.queries import queries

FOLDER = "/root/testdata/sf0.001"
SOME = ["rotation_fit_small", "rotation_budget_small", "stratified_sgd_small", "tucker_predict", "true_rmse", "ranking_measures", "errors_rollup", "confusion_clusters", "theory_bounds", "budget_split", "tensor_trade", "tensor_conv_words", "mode_profile", "block_range_exact", "actual_loss", "gram_product", "spmv_mttkrp", "gd_full_step", "als_observed_step", "two_mode_stage_small", "serial_sgd_small", "recommend_unseen", "similar_topk", "anomaly_events", "space_table", "stream_dedup"]


@pytest.mark.skipif(not os.path.isdir(FOLDER), reason="needs the test tables")
@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_sql(spark, name):
    db = duckdb.connect()
    db.sql("SET TimeZone = 'UTC'")
    for file in os.listdir(FOLDER):
        db.sql(f"CREATE VIEW {file.removesuffix('.parquet')} AS SELECT * FROM '{FOLDER}/{file}'")
    frame, found = queries()[name](spark, FOLDER), db.sql(oracle_sql()[name])
    columns = sorted(frame.columns)
    assert columns == sorted(found.columns)
    got = sorted((tuple(r[c] for c in columns) for r in frame.collect()), key=repr)
    place = [found.columns.index(c) for c in columns]
    assert got == sorted((tuple(r[p] for p in place) for r in found.fetchall()), key=repr)


def test_every_oracle_has_a_query():
    assert set(oracle_sql()) <= set(queries())


def test_subset_of_all_columns_is_observed_als(spark):
    rng = np.random.default_rng(4)
    cells = spark.createDataFrame([(int(a), int(b), int(c), float(y)) for a, b, c, y in zip(*(rng.integers(0, 6, 120) for _ in range(3)), rng.random(120), strict=True)], "i0 int, i1 int, i2 int, y double")
    factors = {m: integer_factor(spark, 6, 2, m) for m in range(3)}
    a = {r.idx: r.vec for r in baselines.als_subset_step(cells, factors, 1, 2, [0, 1], 0.3).collect()}
    b = {r.idx: r.vec for r in baselines.solve_rows(cells, {m: factors[m] for m in (0, 2)}, 1, 2, 0.3).collect()}
    assert all(np.allclose(a[k], b[k]) for k in b)


def test_tucker_and_weighted_cp_fit_small_tensors():
    rng = np.random.default_rng(6)
    f = [rng.random((n, 2)) for n in (6, 5, 4)]
    dense = np.einsum("ar,br,cr->abc", *f)
    core, g = baselines.tucker_local(dense, np.ones_like(dense), [2, 2, 2])
    assert np.abs(np.einsum("xyz,ax,by,cz->abc", core, *g) - dense).max() < 0.05
    h = baselines.wopt_local(dense, np.ones_like(dense), 2, rounds=2000)
    assert np.sqrt(((np.einsum("ar,br,cr->abc", *h) - dense) ** 2).mean()) < 0.1


def test_training_goes_on_from_the_model(spark):
    from tensormill.operators.build import Tensor
    from tensormill.operators.fit import FitConfig, fit, initial_factors

    rng = np.random.default_rng(3)
    frame = lambda n: spark.createDataFrame([(*map(int, rng.integers(0, n, 3)), float(rng.random())) for _ in range(80)] + [(n - 1, n - 1, n - 1, 1.0)], "i0 int, i1 int, i2 int, y double")
    cfg = FitConfig(rank=2, executor="serial", max_stages=2)
    first = fit(spark, Tensor(frame(5)), cfg)
    held = fit(spark, Tensor(frame(7)), FitConfig(rank=2, executor="serial", max_stages=0), first)
    for old, new, fresh in zip(first.arrays, held.arrays, initial_factors([7, 7, 7], cfg), strict=True):
        assert np.array_equal(new[:5], old) and np.array_equal(new[5:], fresh[5:])


@pytest.mark.skipif(not os.path.isdir(FOLDER), reason="needs the test tables")
def test_search_takes_every_query_row(spark):
    rows = spark.read.parquet(f"{FOLDER}/embeddings.parquet").select("vec_id", "embedding").collect()
    ids, vectors = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    expected = set()
    for i in np.flatnonzero(ids % 100 == 0):
        score = np.round(unit @ unit[i], 6)
        expected |= {(ids[i], ids[j]) for j in [j for j in np.lexsort((ids, -score)) if j != i][:5]}
    got = queries()["similar_embeddings"](spark, FOLDER).collect()
    assert {(r.query_id, r.vec_id) for r in got} == expected and len(got) == len(expected)


def test_orthonormal_factors_and_core(spark):
    from tensormill.operators import algebra

    rng = np.random.default_rng(8)
    factors = [np.linalg.qr(rng.standard_normal((n, 2)))[0] for n in (9, 7, 6)]
    core = rng.standard_normal((2, 2, 2))
    dense = np.einsum("xyz,ax,by,cz->abc", core, *factors)
    cells = spark.createDataFrame([(*map(int, at), float(y)) for at, y in np.ndenumerate(dense) for at in [at]], "i0 int, i1 int, i2 int, y double")
    found, bases = algebra.hosvd(cells, [9, 7, 6], [2, 2, 2], extra=2)
    assert np.allclose(np.einsum("xyz,ax,by,cz->abc", found, *bases), dense, atol=1e-6)
    assert all(np.allclose(b.T @ b, np.eye(2), atol=1e-8) for b in bases)
    for m in range(3):
        flat = np.moveaxis(dense, m, 0).reshape(dense.shape[m], -1)
        assert abs(algebra.spectral_norm(cells, m, [9, 7, 6], 40) - np.linalg.norm(flat, 2)) < 1e-4


def test_wide_unfoldings_have_decimal_columns(spark):
    from decimal import Decimal

    from tensormill.operators import algebra

    sizes = [4, 2_000_000_000, 2_000_000_000, 2_000_000_000]
    cells = spark.createDataFrame([(1, 1_999_999_999, 1_999_999_998, 1_999_999_997, 1.0)], "i0 int, i1 int, i2 int, i3 int, y double")
    n = 2 * 10**9
    assert algebra.unfold(cells, 0, sizes).first().col == Decimal((n - 1) + (n - 2) * n + (n - 3) * n * n)


def test_ranking_by_hand(spark):
    from tensormill.operators.metrics import ranking

    found = spark.createDataFrame([(1, 10, 1), (1, 11, 2), (1, 12, 3), (2, 10, 1)], "pattern int, idx int, rank int")
    relevant = spark.createDataFrame([(1, 11), (1, 12), (1, 99), (3, 5)], "pattern int, idx int")
    got = {r.pattern: r for r in ranking(found, relevant, 2).collect()}
    assert (got[1].hits, got[1].precision, got[1].recall) == (1, 0.5, 1 / 3)
    assert abs(got[1].ndcg - (1 / np.log2(3)) / (1 + 1 / np.log2(3))) < 1e-12
    assert got[3].hits == 0 and got[3].ndcg == 0 and 2 not in got


def test_increments_survive_a_restart(spark, tmp_path):
    from tensormill.operators.fit import FitConfig
    from tensormill.streaming.incremental import IncrementalTrainer

    rows = lambda low, high: spark.createDataFrame([(f"u{n % 7}", n % 5, n % 3, 1.0 + n % 4) for n in range(low, high)], "key0 string, key1 int, key2 int, y double")
    make = lambda: IncrementalTrainer(spark, ["string", "int", "int"], FitConfig(rank=2, executor="serial", max_stages=2), str(tmp_path / "store"))
    first = make()
    assert first.absorb(rows(0, 40), 0) and first.absorb(rows(40, 60), 1) and not first.absorb(rows(0, 99), 1)
    again = make()  # as after the loss of the driver
    assert not again.absorb(rows(0, 40), 0) and again.absorb(rows(60, 70), 2)
    assert again.cells.count() == 70 and again.dictionary(0).count() == 7
    assert len(again.train().rows) == 2


def test_perturbation_bounds_the_distance():
    from tensormill.operators.costs import perturbation_gap

    rng = np.random.default_rng(9)
    old = [rng.standard_normal((n, 3)) for n in (6, 5, 4)]
    new = [f + 0.1 * rng.standard_normal(f.shape) for f in old]
    dense = lambda f: np.einsum("ar,br,cr->abc", *f)
    norms, moves = [np.linalg.norm(f) for f in old], [np.linalg.norm(b - a) for a, b in zip(old, new, strict=True)]
    assert np.linalg.norm(dense(new) - dense(old)) <= perturbation_gap(norms, moves)


def test_as_of_and_range_joins_against_loops(spark):
    from tensormill.operators.joins import as_of_join, range_join, supported

    rng = np.random.default_rng(10)
    stamp = lambda n: f"2024-01-{1 + n // 24:02d} {n % 24:02d}:00:00"
    facts = [(int(rng.integers(3)), int(rng.integers(600)), float(n)) for n in range(60)]
    asks = [(int(rng.integers(4)), int(rng.integers(600)), n) for n in range(80)]
    right = spark.createDataFrame([(k, stamp(t), v) for k, t, v in facts], "key int, ts string, value double").withColumn("ts", F.to_timestamp("ts"))
    left = spark.createDataFrame([(k, stamp(t), n) for k, t, n in asks], "key int, ts string, n int").withColumn("ts", F.to_timestamp("ts"))
    got = {r.n: r.value for r in as_of_join(left, right, "key", "ts", "value", "day").collect()}
    for k, t, n in asks:
        before = [(u, v) for key, u, v in facts if key == k and u <= t]
        assert got[n] == (max(before)[1] if before else None)
    points = spark.createDataFrame([(k, t, n) for k, t, n in asks], "key int, at int, n int")
    ranges = spark.createDataFrame([(k, t, t + int(v) - 5, int(v)) for k, t, v in facts], "key int, low int, high int, id int")
    found = {(r.n, r.id) for r in range_join(points, ranges, "at", "low", "high", 37.0, ["key"]).collect()}
    assert found == {(n, int(v)) for k, t, n in asks for key, u, v in facts if k == key and u <= t < u + int(v) - 5}
    cells = spark.createDataFrame([(a, b, 1.0) for a, b in ((0, 0), (0, 1), (1, 0), (1, 1), (2, 1), (2, 2))], "i0 int, i1 int, y double")
    from tensormill.sources.shared import keeper

    assert sorted((r.i0, r.i1) for r in supported(cells, {"i0": 2, "i1": 2}, keeper(spark)).collect()) == [(0, 0), (0, 1), (1, 0), (1, 1)]


def test_late_rows_go_to_their_own_folder(spark, tmp_path):
    import time

    from tensormill.streaming.incremental import with_late_rows

    folder = str(tmp_path / "in")
    for k, hours in enumerate(([0, 1], [10, 11], [2, 12])):
        spark.createDataFrame([(h, f"2024-01-01 {h:02d}:00:00") for h in hours], "h int, ts string").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(folder)
        time.sleep(1.1 * (k < 2))  # files are read in the order of their times
    stream = spark.readStream.schema("h int, ts timestamp").option("maxFilesPerTrigger", 1).parquet(folder)
    with_late_rows(stream, str(tmp_path / "out"), str(tmp_path / "late"), str(tmp_path / "check")).awaitTermination()
    read = lambda name: sorted(r.h for r in spark.read.parquet(str(tmp_path / name)).collect())
    assert read("out") == [0, 1, 10, 11, 12] and read("late") == [2]


def test_sketches_are_close(spark):
    from tensormill.functions.tables import mode_sketches

    cells = spark.range(20_000).select((F.col("id") % 700).cast("int").alias("i0"), (F.col("id") % 13).cast("int").alias("i1"), F.col("id").cast("double").alias("y"))
    got = mode_sketches(cells, ["i0", "i1"]).collect()
    assert abs(got[0]["size"] - 700) < 35 and got[1]["size"] == 13
    assert abs(got[0].median_y - 10_000) < 600


def test_support_is_asked_as_often_as_in_the_sql(spark, tmp_path):
    # a chain of customers and parts that goes cell group by cell group, in more than twelve turns
    spark.range(720).selectExpr("id AS o_orderkey", "id DIV 18 AS o_custkey", "add_months(date'2020-01-01', cast(id % 18 AS int)) AS o_orderdate").write.parquet(str(tmp_path / "orders.parquet"))
    spark.range(720).selectExpr("id AS l_orderkey", "(id + 5) DIV 26 AS l_partkey", "10.0D AS l_quantity").write.parquet(str(tmp_path / "lineitem.parquet"))
    db = duckdb.connect()
    for name in ("orders", "lineitem"):
        db.sql(f"CREATE VIEW {name} AS SELECT * FROM '{tmp_path}/{name}.parquet/*.parquet'")
    expected = {r[:3] for r in db.sql(f"SELECT i0, i1, i2 FROM ({oracle_sql()['support_core']})").fetchall()}
    assert 0 < len(expected) < 720
    assert {r[:3] for r in queries()["support_core"](spark, str(tmp_path)).select("i0", "i1", "i2").collect()} == expected


def test_nearest_rows_are_those_of_all_pairs(spark, monkeypatch):
    from pyspark.sql import Window

    from tensormill.functions.vec import cosine
    from tensormill.operators import model

    rng = np.random.default_rng(15)
    vectors = [v.tolist() for v in rng.normal(size=(150, 5))] + [v.tolist() for v in rng.integers(-1, 2, (150, 5)).astype(float)]
    vectors += [(np.array(vectors[i]) * 3).tolist() for i in range(40)] + [vectors[i] for i in range(20)]
    vectors += [None, [], [0.0] * 5, [1.0, None, 1.0, 1.0, 1.0], [float("nan"), 1.0, 1.0, 1.0, 1.0], [float("inf"), 1.0, 1.0, 1.0, 1.0], [1e200] * 5, [1e-200] * 5, [1.0, 2.0, 3.0], [3.0, 2.0, 3.0]]
    factor = spark.createDataFrame(list(enumerate(vectors)), "idx int, vec array<double>").repartition(3)
    asked = factor.filter("idx % 3 = 0 or idx > 355")
    pairs = asked.select(F.col("idx").alias("query"), F.col("vec").alias("q")).crossJoin(factor).filter("idx != query").withColumn("score", F.round(cosine(F.col("vec"), F.col("q")), 9)).filter("score is not null")
    place = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "idx"))
    expected = {tuple(map(str, r)) for r in pairs.withColumn("rank", place).filter("rank <= 4").select("query", "idx", "score", "rank").collect()}
    monkeypatch.setattr(model.Nearest, "ROWS", 7)
    monkeypatch.setattr(model.Nearest, "QUERIES", 11)
    monkeypatch.setattr(model.Nearest, "HELD", 50)
    got = model.similar_each(factor, asked, 4).select("query", "idx", "score", "rank")
    assert {tuple(map(str, r)) for r in got.collect()} == expected and len(expected) > 400
    nearest = model.Nearest(np.arange(40), rng.normal(size=(40, 5)), 4)
    nearest.add(np.arange(9000), rng.normal(size=(9000, 5)))
    assert len(nearest.left()[0]) == 160  # not all pairs


def test_searches_look_at_the_first_of_equal_rows(spark):
    from tensormill.operators import model

    rng = np.random.default_rng(14)
    vectors = rng.integers(1, 3, (60, 2)).astype(float)
    factor = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vectors)], "idx int, vec array<double>")
    assert model.first_of_equal(factor, 3).count() <= 12
    got = {(r.query, r["rank"]): (r.idx, r.score) for r in model.similar_each(factor, factor.filter("idx % 7 = 0"), 3).collect()}
    unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    for q in range(0, 60, 7):
        score = np.round(unit @ unit[q], 9)
        for place, i in enumerate([i for i in np.lexsort((np.arange(60), -score)) if i != q][:3], 1):
            assert got[q, place][0] == i and abs(got[q, place][1] - score[i]) < 1e-8
    patterns = spark.createDataFrame([(p, p % 60, p % 7) for p in range(90)], "pattern int, i0 int, i2 int")
    found = {(r.pattern, r["rank"]): r.idx for r in model.recommend_all(patterns, {0: factor, 1: factor, 2: factor}, 1, 4).collect()}
    for p in range(90):
        score = vectors @ (vectors[p % 60] * vectors[p % 7])
        assert [found[p, n] for n in range(1, 5)] == np.lexsort((np.arange(60), -score))[:4].tolist()
    assert len(found) == 360


@pytest.mark.skipif(not os.path.isdir(FOLDER), reason="needs the test tables")
@pytest.mark.parametrize("name", ["barrier_table", "role_schedule", "khatri_rao_small", "outer_small", "kronecker_small", "storage_table", "cost_table", "space_table", "theory_bounds"])
def test_cost_tables_read_given_tables(spark, name, tmp_path):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        queries()[name](spark, str(tmp_path)).collect()
    test_query_equals_its_sql(spark, name)


@pytest.mark.skipif(not os.path.isdir(FOLDER), reason="needs the test tables")
@pytest.mark.parametrize("name", ["stream_dedup", "stream_sessions"])
def test_streams_do_not_gather_rows_on_the_driver(spark, name):
    before = {t.name for t in spark.catalog.listTables()}
    test_query_equals_its_sql(spark, name)
    assert {t.name for t in spark.catalog.listTables()} == before


def test_spectral_norms_make_the_cells_once(spark, monkeypatch):
    from tensormill.operators.build import Tensor
    from tensormill.plans import workloads

    made = spark.sparkContext.accumulator(0)

    def counted(batches):
        for batch in batches:
            made.add(batch.num_rows)
            yield batch

    cells = spark.range(60).selectExpr("cast(id % 5 as int) AS i0", "cast(id % 4 as int) AS i1", "cast(id % 3 as int) AS i2", "cast(id as double) AS y")
    monkeypatch.setattr(workloads, "trade", lambda s, d: Tensor(cells.mapInArrow(counted, cells.schema)))
    assert queries()["spectral_norms"](spark, "").count() == 3 and made.value == 60


def test_measuring_runs_make_the_cells_once(spark):
    from tensormill.operators.build import Tensor
    from tensormill.plans import workloads

    made = spark.sparkContext.accumulator(0)

    def counted(batches):
        for batch in batches:
            made.add(batch.num_rows)
            yield batch

    cells = spark.range(60).selectExpr("cast(id % 5 as int) AS i0", "cast(id % 4 as int) AS i1", "cast(id % 3 as int) AS i2", "cast(id as double) / 60 AS y")
    tensor = lambda: Tensor(cells.mapInArrow(counted, cells.schema))
    assert workloads.memory_by_order(spark, {3: tensor()}).count() == 2 and made.value == 60
    assert workloads.slot_scaling(spark, tensor(), [1, 2], 1).count() == 2 and made.value == 120
    assert workloads.early_stop_sweep(spark, tensor(), [0.5, 1.0], stages=1).count() == 2 and made.value == 180


def test_steps_over_cells_hold_no_interpreted_functions(spark):
    from tensormill.operators import algebra

    rng = np.random.default_rng(11)
    cells = spark.createDataFrame([(int(a), int(b), int(c), float(y)) for a, b, c, y in zip(*(rng.integers(0, 6, 80) for _ in range(3)), rng.random(80), strict=True)], "i0 int, i1 int, i2 int, y double")
    factors = {m: algebra.init_factor(spark, 6, 3, m) for m in range(3)}
    others = {m: factors[m] for m in (0, 2)}
    frames = [algebra.mttkrp(cells, factors, 1, 3), algebra.spmv_mttkrp(cells, factors, 1, 3), baselines.normal_equations(cells, others, 1, 3), baselines.als_subset_step(cells, factors, 1, 3, [1], 0.1), algebra.rmse(cells, factors, 3)]
    for frame in frames:
        assert "lambda" not in frame._jdf.queryExecution().optimizedPlan().toString()
    assert algebra.predicted(cells, factors, 3).exceptAll(algebra.predicted(cells, factors)).count() == 0
    dense = {r.idx: np.array(r.vec) for r in algebra.mttkrp(cells, factors, 1, 3).collect()}
    rows = {m: {r.idx: np.array(r.vec) for r in factors[m].collect()} for m in others}
    for i, vec in dense.items():
        assert np.allclose(vec, sum(r.y * rows[0][r.i0] * rows[2][r.i2] for r in cells.filter(f"i1 = {i}").collect()))
