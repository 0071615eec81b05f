"""DuckDB SQL for the registered queries. Factors of the algebra queries have integer entries, so that sums are exact."""

from __future__ import annotations

SALES = "orders JOIN lineitem ON o_orderkey = l_orderkey"


def tensor_sql(source: str, keys: list[str], measure: str | None) -> str:
    """CTEs raw and cells (i0.., y)."""
    raw = ", ".join(f"{k} AS k{n}" for n, k in enumerate(keys))
    ids = ", ".join(f"CAST(dense_rank() OVER (ORDER BY k{n}) - 1 AS INTEGER) AS i{n}" for n in range(len(keys)))
    cols = ", ".join(f"i{n}" for n in range(len(keys)))
    value, how = ("1.0::DOUBLE", "sum(y)") if measure is None else (measure, "avg(y)")
    return f"raw AS (SELECT {raw}, {value} AS y FROM {source}), numbered AS (SELECT {ids}, y FROM raw), cells AS (SELECT {cols}, CAST({how} AS DOUBLE) AS y FROM numbered GROUP BY {cols})"


RATING = "CAST(ceil(l_quantity / 10) AS DOUBLE)"
WORDS = r"regexp_extract_all(lower(text), '\p{L}+')"
STAGE_KEYS = ["l_linenumber", "o_orderpriority", "date_trunc('year', o_orderdate)", "l_returnflag"]


def without_stop_words(texts: str, keys: str) -> str:
    """(keys, word) without words that more than half of the texts hold."""
    each = f"(SELECT {keys}, unnest({WORDS}) AS word FROM {texts})"
    stop = f"SELECT word FROM (SELECT DISTINCT {keys}, word FROM {each}) GROUP BY word HAVING count(*) > 0.5 * (SELECT count(*) FROM {texts})"
    return f"(SELECT * FROM {each} WHERE word NOT IN ({stop}))"


TENSORS = {
    "purchases": tensor_sql(SALES, ["o_custkey", "l_partkey", "date_trunc('month', o_orderdate)"], RATING),
    "purchases_day": tensor_sql(SALES, ["o_custkey", "l_partkey", "date_trunc('day', o_orderdate)"], RATING),
    "brand": tensor_sql(f"{SALES} JOIN part ON l_partkey = p_partkey", ["o_custkey", "l_partkey", "p_brand"], RATING),
    "order4": tensor_sql(SALES, ["o_custkey", "l_partkey", "l_suppkey", "date_trunc('month', o_orderdate)"], RATING),
    "order5": tensor_sql(SALES, ["o_custkey", "l_partkey", "l_suppkey", "date_trunc('month', l_shipdate)", "o_orderpriority"], RATING),
    "events": tensor_sql("events", ["user_id", "event_type", "date_trunc('hour', ts)"], "value"),
    "trade": tensor_sql(f"{SALES} JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey", ["c_nationkey", "s_nationkey", "date_trunc('month', o_orderdate)"], None),
    "places": tensor_sql(f"{SALES} JOIN customer ON o_custkey = c_custkey", ["o_custkey", "l_partkey", "c_nationkey", "date_trunc('month', o_orderdate)"], RATING),
    "social": tensor_sql(f"(SELECT * FROM (SELECT lag(v) OVER (PARTITION BY p, mon ORDER BY v) AS u, v, mon FROM (SELECT DISTINCT o_custkey AS v, l_partkey AS p, date_trunc('month', o_orderdate) AS mon FROM {SALES})) WHERE u IS NOT NULL)", ["u", "v", "mon"], None),
    "doc_words": tensor_sql(without_stop_words("(SELECT source, doc_id, stars, text FROM documents JOIN (SELECT doc_id, 1 + 4 * avg(quality) AS stars FROM labels GROUP BY doc_id) USING (doc_id))", "source, doc_id, stars"), ["source", "doc_id", "word"], "stars"),
    "conv_words": tensor_sql(without_stop_words("conversations", "conv_id, role"), ["conv_id", "role", "word"], None),
    "stage": tensor_sql(SALES, STAGE_KEYS[:3], "l_quantity / 10"),
    "stage4": tensor_sql(SALES, STAGE_KEYS, "l_quantity / 10"),
}
P = "WITH " + TENSORS["purchases"]
OBS = "obs AS (SELECT row_number() OVER (ORDER BY i0, i1, i2, y) - 1 AS obs_id, * FROM cells)"
RANK = 2


def entry(mode: int, r: int, idx: str | None = None) -> str:
    return f"(1 + ({idx or f'i{mode}'}::BIGINT * 7919 + {r * 104729 + mode * 1299709}) % 7)::DOUBLE"


def guess(order: int = 3) -> str:
    return "(" + " + ".join(" * ".join(entry(m, r) for m in range(order)) for r in range(RANK)) + ")"


def sizes() -> str:
    return "sizes AS (SELECT max(i0) + 1 AS n0, max(i1) + 1 AS n1, max(i2) + 1 AS n2 FROM cells)"


def gram_sum(mode: int, r: int, s: int) -> str:
    return f"(SELECT sum({entry(mode, r, 'x')} * {entry(mode, s, 'x')}) FROM (SELECT unnest(range(n{mode})) AS x FROM sizes))"


def vector_rows(inner: str) -> str:
    """(idx, r, value) from idx and c0.. columns."""
    return " UNION ALL ".join(f"SELECT CAST(idx AS INTEGER) AS idx, {r} AS r, CAST(c{r} AS DOUBLE) AS value FROM ({inner})" for r in range(RANK))


def mttkrp_sql(mode: int) -> str:
    others = [m for m in range(3) if m != mode]
    sums = ", ".join(f"sum(y * {' * '.join(entry(m, r) for m in others)}) AS c{r}" for r in range(RANK))
    return f"{P} SELECT idx, r, round(value, 3) AS value FROM ({vector_rows(f'SELECT i{mode} AS idx, {sums} FROM cells GROUP BY i{mode}')})"


def gd_sql(mode: int, step: float, reg: float) -> str:
    others = [m for m in range(3) if m != mode]
    sums = ", ".join(f"any_value({entry(mode, r)}) - {step} * (sum(({guess()} - y) * {' * '.join(entry(m, r) for m in others)}) + {reg} * count(*) * any_value({entry(mode, r)})) AS c{r}" for r in range(RANK))
    return f"{P} SELECT idx, r, round(value, 3) AS value FROM ({vector_rows(f'SELECT i{mode} AS idx, {sums} FROM cells GROUP BY i{mode}')})"


def als_sql(ridge: float) -> str:
    z = lambda r: f"({entry(1, r)} * {entry(2, r)})"
    sums = f"SELECT i0 AS idx, sum({z(0)} * {z(0)}) + {ridge} AS p, sum({z(0)} * {z(1)}) AS q, sum({z(1)} * {z(1)}) + {ridge} AS s, sum({z(0)} * y) AS b0, sum({z(1)} * y) AS b1 FROM cells GROUP BY i0"
    solved = f"SELECT idx, (s * b0 - q * b1) / (p * s - q * q) AS c0, (p * b1 - q * b0) / (p * s - q * q) AS c1 FROM ({sums})"
    return f"{P} SELECT idx, r, round(value, 5) AS value FROM ({vector_rows(solved)})"


def column_sql(ridge: float) -> str:
    z = lambda r: f"({entry(1, r)} * {entry(2, r)})"
    solved = f"SELECT i0 AS idx, sum({z(0)} * (y - {entry(0, 1)} * {z(1)})) / (sum({z(0)} * {z(0)}) + {ridge}) AS c0, any_value({entry(0, 1)}) AS c1 FROM cells GROUP BY i0"
    return f"{P} SELECT idx, r, round(value, 5) AS value FROM ({vector_rows(solved)})"


def gd_full_sql(step: float, reg: float) -> str:
    grams = {(r, s): " * ".join(gram_sum(m, r, s) for m in (1, 2)) for r in range(RANK) for s in range(RANK)}
    sums = ", ".join(f"sum(y * {entry(1, r)} * {entry(2, r)}) AS s{r}" for r in range(RANK))
    cols = ", ".join(f"{entry(0, r, 'idx')} - {step} * (({' + '.join(f'{entry(0, s, chr(105) + chr(100) + chr(120))} * {grams[s, r]}' for s in range(RANK))}) - s{r} + {reg} * {entry(0, r, 'idx')}) AS c{r}" for r in range(RANK))
    return f"{P}, {sizes()} SELECT idx, r, round(value, 2) AS value FROM ({vector_rows(f'SELECT idx, {cols} FROM (SELECT i0 AS idx, {sums} FROM cells GROUP BY i0)')})"


def steps_sql(order: int, stages: list[tuple[int, int, int]]) -> str:
    """CTE steps: the observations in the order of a fit with two slots; ``stages`` has rotor, anchor and sweeps of each."""
    half = lambda of: "CASE " + " ".join(f"WHEN {of} = {m} THEN floor(i{m} * 2 / n{m}::DOUBLE)" for m in range(order)) + " END"
    rows = ", ".join(f"({t}, {r}, {a}, {k})" for t, (r, a, n) in enumerate(stages) for k in range(n))
    return f"steps AS (SELECT row_number() OVER (ORDER BY t, sweep, (block - slot + 2) % 2, slot, obs_id) AS n, * FROM (SELECT *, CAST({half('a')} AS INTEGER) AS slot, CAST({half('r')} AS INTEGER) AS block FROM obs, sizes, (VALUES {rows}) st(t, r, a, sweep)))"


def numbered_cells(order: int) -> str:
    cols = ", ".join(f"i{m}" for m in range(order))
    return f"obs AS (SELECT row_number() OVER (ORDER BY {cols}, y) - 1 AS obs_id, * FROM cells), sizes AS (SELECT {', '.join(f'max(i{m}) + 1 AS n{m}' for m in range(order))} FROM cells)"


def training_sql(order: int, steps: str, trained: str, step: float = 0.01, reg: float = 0.1, low: float | None = None, l1: float = 0.0) -> str:
    """The factors after steps one after the other: a recursion that holds them as lists. ``trained`` tells by {m} whether mode m moves."""
    cut = (lambda x: f"greatest({x}, {low}::DOUBLE)") if low is not None else (lambda x: x)
    start = lambda m: f"list_transform(range(2 * n{m}), lambda x: 0.5 + ((x // 2) * 7919 + (x % 2) * 104729 + {m * 1299709}) % 1009 / 1009.0::DOUBLE)"
    at = lambda m, r: f"f.f{m}[s.i{m} * 2 + {r + 1}]"
    e = "(" + " + ".join(" * ".join(at(m, r) for m in range(order)) for r in (0, 1)) + " - s.y)"

    def put(m: int) -> str:
        others = lambda r: " * ".join(at(k, r) for k in range(order) if k != m)
        sign = lambda r: f" + {l1} * sign({at(m, r)})" if l1 else ""
        new = [cut(f"{at(m, r)} - {step} * ({e} * ({others(r)}) + {reg} * {at(m, r)}{sign(r)})") for r in (0, 1)]
        moved = f"list_transform(f.f{m}, lambda x, p: CASE WHEN p = s.i{m} * 2 + 1 THEN {new[0]} WHEN p = s.i{m} * 2 + 2 THEN {new[1]} ELSE x END)"
        return f"CASE WHEN {trained.format(m=m)} THEN {moved} ELSE f.f{m} END"

    out = " UNION ALL ".join(f"SELECT {m} AS mode, CAST(place AS INTEGER) AS place, round(f{m}[place + 1], 6) AS value FROM last, (SELECT unnest(range(2 * n{m})) AS place FROM sizes)" for m in range(order))
    tensor = TENSORS["stage" if order == 3 else "stage4"]
    return f"""WITH RECURSIVE {tensor}, {numbered_cells(order)}, {steps}, fit AS (
  SELECT 0::BIGINT AS n, {', '.join(f'{start(m)} AS f{m}' for m in range(order))} FROM sizes
  UNION ALL SELECT s.n, {', '.join(put(m) for m in range(order))} FROM fit f JOIN steps s ON s.n = f.n + 1
), last AS (SELECT * FROM fit ORDER BY n DESC LIMIT 1) {out}"""


def stages_sql(order: int, stages: list[tuple[int, int, int]], **settings) -> str:
    return training_sql(order, steps_sql(order, stages), "s.r = {m} OR s.a = {m}", **settings)


def strata_steps() -> str:
    half = lambda m: f"CAST(floor(i{m} * 2 / n{m}::DOUBLE) AS INTEGER)"
    return f"steps AS (SELECT row_number() OVER (ORDER BY ((b1 - b0 + 2) % 2) * 2 + (b2 - b0 + 2) % 2, b0, obs_id) AS n, * FROM (SELECT *, {', '.join(f'{half(m)} AS b{m}' for m in range(3))} FROM obs, sizes))"


def even(mode: int, parts: int = 4) -> str:
    return f"CAST(floor(i{mode}::BIGINT * {parts} / n{mode}::DOUBLE) AS INTEGER)"


def vec_sql(alias: str) -> str:
    return f"{alias}.embedding"


def oracle_sql() -> dict[str, str]:
    out = {}
    for name, ctes in TENSORS.items():
        if name.startswith("stage"):
            continue
        order = ctes.count(" OVER (ORDER BY k")
        out[f"tensor_{name}"] = f"WITH {ctes} SELECT {', '.join(f'i{m}' for m in range(order))}, round(y, 6) AS y FROM cells"
    out["dictionary_modes"] = f"{P} SELECT 0 AS mode, dense_rank() OVER (ORDER BY k0) - 1 AS idx, CAST(k0 AS VARCHAR) AS key FROM (SELECT DISTINCT k0 FROM raw) UNION ALL SELECT 1, dense_rank() OVER (ORDER BY k1) - 1, CAST(k1 AS VARCHAR) FROM (SELECT DISTINCT k1 FROM raw) UNION ALL SELECT 2, dense_rank() OVER (ORDER BY k2) - 1, strftime(k2, '%Y-%m-%d') FROM (SELECT DISTINCT k2 FROM raw)"
    profile = " UNION ALL ".join(f"SELECT {m} AS mode, count(*) AS size, CAST(sum(n) AS BIGINT) AS cells, max(n) AS largest, round(sum(n) / count(*), 6) AS mean, round(max(n) * count(*) / sum(n), 6) AS skew FROM (SELECT count(*) AS n FROM cells GROUP BY i{m})" for m in range(3))
    out["mode_profile"] = f"{P} {profile}"
    out["choose_rotor"] = f"{P}, prof AS ({profile}), fits AS (SELECT * FROM prof WHERE size > 16 ORDER BY size, mode LIMIT 1) SELECT mode, size FROM fits"
    out["role_schedule"] = out["choose_rotor"].replace("SELECT mode, size FROM fits", "SELECT stage, CAST(list_extract(others, 1 + stage % 2) AS INTEGER) AS anchor, CAST(list_extract(others, 2 - stage % 2) AS INTEGER) AS mirror FROM (SELECT CASE mode WHEN 0 THEN [1, 2] WHEN 1 THEN [0, 2] ELSE [0, 1] END AS others FROM fits), (SELECT CAST(unnest(range(6)) AS INTEGER) AS stage)")
    out["split_train_test"] = f"{P}, {OBS} SELECT (obs_id * 7919 + 13) % 100 >= 90 AS test, count(*) AS cells, CAST(sum(i0) AS BIGINT) AS customers FROM obs GROUP BY 1"
    out["split_incremental"] = f"{P}, {OBS} SELECT CAST(CASE WHEN h < 70 THEN 0 WHEN h < 80 THEN 1 WHEN h < 90 THEN 2 ELSE 3 END AS INTEGER) AS part, count(*) AS cells FROM (SELECT (obs_id * 7919 + 13) % 100 AS h FROM obs) GROUP BY 1"
    out["block_even"] = f"{P}, {sizes()} SELECT {even(0)} AS block, count(*) AS cells FROM cells, sizes GROUP BY 1"
    out["block_range_exact"] = f"{P} SELECT CAST(idx AS INTEGER) AS idx, n, CAST(least(floor((run - 1) * 4 / total), 3) AS INTEGER) AS block FROM (SELECT idx, n, CAST(sum(n) OVER (ORDER BY idx) AS DOUBLE) AS run, CAST(sum(n) OVER () AS DOUBLE) AS total FROM (SELECT i1 AS idx, count(*) AS n FROM cells GROUP BY i1))"
    out["block_loads"] = f"{P}, {sizes()} SELECT {even(0)} AS slot, {even(2)} AS rotor_block, count(*) AS cells FROM cells, sizes GROUP BY 1, 2"
    out["copies_sizes"] = f"{P} SELECT anchor, (SELECT count(*) FROM cells) AS cells FROM (SELECT CAST(unnest([0, 1]) AS INTEGER) AS anchor)"
    out["strata_ids"] = f"{P}, {sizes()} SELECT b0 AS worker, CAST(((b1 - b0 + 4) % 4) * 4 + (b2 - b0 + 4) % 4 AS INTEGER) AS stratum, count(*) AS cells FROM (SELECT {even(0)} AS b0, {even(1)} AS b1, {even(2)} AS b2 FROM cells, sizes) GROUP BY 1, 2"
    zipf = f"{P}, {sizes()}, z AS (SELECT CAST(floor(pow((((i0::BIGINT * 31 + i1) * 31 + i2) * 7919 + 13) % 10007 / 10007.0::DOUBLE, 3) * n1) AS INTEGER) AS i1 FROM cells, sizes), top AS (SELECT max(i1) + 1 AS n FROM z)"
    run = "SELECT n, CAST(least(floor((run - 1) * 4 / total), 3) AS INTEGER) AS block FROM (SELECT n, CAST(sum(n) OVER (ORDER BY idx) AS DOUBLE) AS run, CAST(sum(n) OVER () AS DOUBLE) AS total FROM (SELECT i1 AS idx, count(*) AS n FROM z GROUP BY i1))"
    out["skew_loads"] = f"{zipf} SELECT CAST(floor(i1::BIGINT * 4 / n::DOUBLE) AS INTEGER) AS block, count(*) AS cells, 'even' AS strategy FROM z, top GROUP BY 1 UNION ALL SELECT block, CAST(sum(n) AS BIGINT), 'range' FROM ({run}) GROUP BY block"
    out["init_factors"] = f"{P}, {sizes()} SELECT CAST(x AS INTEGER) AS idx, r, round(0.5 + ((x * 7919 + r * 104729 + 1299709) % 1009) / 1009.0::DOUBLE, 9) AS value FROM (SELECT unnest(range(n1)) AS x FROM sizes), (SELECT CAST(unnest(range(3)) AS INTEGER) AS r)"
    out["cp_predict"] = f"{P} SELECT i0, i1, i2, {guess()} AS y_hat FROM cells"
    out["objective"] = f"{P} SELECT round(0.5 * sum(power({guess()} - y, 2)), 1) AS loss, round(0.1 * sum({' + '.join(f'power({entry(m, r)}, 2)' for m in range(3) for r in range(RANK))}), 1) AS penalty FROM cells"
    out["rmse_train"] = f"{P} SELECT round(sqrt(avg(power({guess()} - y, 2))), 6) AS rmse, count(*) AS cells FROM cells"
    out["empirical_loss"] = f"{P} SELECT round(sqrt(avg(power({guess()} - y, 2))), 6) AS loss FROM cells"
    dense = " + ".join(" * ".join(gram_sum(m, r, s) for m in range(3)) for r in range(RANK) for s in range(RANK))
    out["actual_loss"] = f"{P}, {sizes()} SELECT round(squares, 0) AS squares, round(sqrt(squares / (n0::DOUBLE * n1 * n2)), 6) AS loss FROM (SELECT (SELECT sum(y * y) - 2 * sum(y * {guess()}) FROM cells) + {dense} AS squares), sizes"
    grams = lambda body: " UNION ALL ".join(f"SELECT {r} AS r, {s} AS s, CAST({body(r, s)} AS DOUBLE) AS value" for r in range(RANK) for s in range(RANK))
    out["gram"] = f"{P}, {sizes()} {grams(lambda r, s: gram_sum(0, r, s))}"
    out["gram_product"] = f"{P}, {sizes()} {grams(lambda r, s: ' * '.join(gram_sum(m, r, s) for m in range(3)))}"
    for m in range(3):
        out[f"mttkrp_mode{m}"] = mttkrp_sql(m)
    out["spmv_mttkrp"] = mttkrp_sql(0)
    out["als_mapreduce_step"] = mttkrp_sql(0)
    out["unfold_mode"] = f"{P}, {sizes()} SELECT i1 AS row, i0::BIGINT + i2::BIGINT * n0 AS col, round(y, 6) AS y FROM cells, sizes"
    out["mode_product"] = f"{P} SELECT CAST(row AS INTEGER) AS i2, i0, i1, round(sum(y * (1 + (row + i2) % 3)), 6) AS y FROM cells, (SELECT unnest(range(2)) AS row) GROUP BY 1, 2, 3"
    margins = f"WITH {TENSORS['stage']}, " + ", ".join(f"m{m} AS (SELECT i{m} AS idx, CAST(count(*) AS DOUBLE) AS a, CAST(count(*) FILTER (WHERE y >= 2.5) AS DOUBLE) AS b FROM numbered GROUP BY 1)" for m in range(3))
    out["khatri_rao_small"] = f"{margins} SELECT m0.idx AS i, m1.idx AS j, m0.a * m1.a AS c0, m0.b * m1.b AS c1 FROM m0, m1"
    out["fro_norm"] = f"{P} SELECT round(sqrt(sum(y * y)), 6) AS norm FROM cells"
    out["gd_observed_step"] = gd_sql(0, 1e-6, 0.1)
    out["param_server_step"] = gd_sql(1, 1e-6, 0.1)
    out["gd_full_step"] = gd_full_sql(1e-9, 0.1)
    out["als_observed_step"] = als_sql(0.5)
    out["als_subset_step"] = als_sql(0.5)
    out["column_descent_step"] = column_sql(0.5)
    fixed = lambda n, sweeps=(1,), others=(1, 2): [(0, others[t % len(others)], sweeps[min(t, len(sweeps) - 1)]) for t in range(n)]
    out["two_mode_stage_small"] = stages_sql(3, fixed(1))
    out["rotation_fit_small"] = stages_sql(3, fixed(4))
    out["rotation_budget_small"] = stages_sql(3, fixed(4, (2, 2, 1, 1)))
    out["rotation_cycling_small"] = stages_sql(3, [(t % 3, (t + 1) % 3, 1) for t in range(3)])
    out["order4_stage_small"] = stages_sql(4, fixed(3, others=(1, 2, 3)))
    out["nonneg_stage_small"] = stages_sql(3, fixed(2), low=0.6)
    out["lasso_stage_small"] = stages_sql(3, fixed(2), l1=0.05)
    out["serial_sgd_small"] = training_sql(3, "steps AS (SELECT obs_id + 1 AS n, * FROM obs)", "true")
    out["stratified_sgd_small"] = training_sql(3, strata_steps(), "true")
    shares = "SELECT slot, rotor_block, cells, cells * (sum(cells) OVER () // 5) / sum(cells) OVER ()::DOUBLE AS exact, sum(cells) OVER () // 5 AS budget FROM loads"
    out["budget_split"] = f"{P}, {sizes()}, loads AS (SELECT {even(0)} AS slot, {even(2)} AS rotor_block, count(*) AS cells FROM cells, sizes GROUP BY 1, 2), shares AS ({shares}) SELECT slot, rotor_block, cells, CAST(floor(exact) + CASE WHEN row_number() OVER (ORDER BY floor(exact) - exact, slot, rotor_block) <= budget - sum(floor(exact)) OVER () THEN 1 ELSE 0 END AS BIGINT) AS updates FROM shares"
    out["subproblem_view"] = f"{P} SELECT i2 AS row, i0 AS col, {entry(1, 0)} AS w0, {entry(1, 1)} AS w1, round(y, 6) AS y FROM cells"
    core = {(0, 0, 0): 1, (0, 1, 0): 2, (0, 1, 1): 1, (1, 0, 1): 3, (1, 1, 0): 1, (1, 1, 1): 2}
    out["tucker_predict"] = f"{P} SELECT i0, i1, i2, CAST({' + '.join(f'{v} * {entry(0, a)} * {entry(1, b)} * {entry(2, c)}' for (a, b, c), v in core.items())} AS DOUBLE) AS y_hat FROM cells"
    out["outer_small"] = f"{margins} SELECT m0.idx AS i0, m1.idx AS i1, m2.idx AS i2, m0.a * m1.a * m2.a AS y FROM m0, m1, m2"
    parts = ", ".join(f"p{m} AS (SELECT idx, 0 AS col, a AS value FROM m{m} UNION ALL SELECT idx, 1, b FROM m{m})" for m in range(2))
    out["kronecker_small"] = f"{margins}, {parts} SELECT CAST(p0.idx * (SELECT count(*) FROM m1) + p1.idx AS INTEGER) AS row, CAST(p0.col * 2 + p1.col AS INTEGER) AS col, p0.value * p1.value AS value FROM p0, p1"
    out["pinv_small"] = f"{P}, {sizes()}, g AS (SELECT {gram_sum(0, 0, 0)} AS p, {gram_sum(0, 0, 1)} AS q, {gram_sum(0, 1, 1)} AS s) " + " UNION ALL ".join(f"SELECT {r} AS r, {c} AS s, round({x} / (p * s - q * q), 9) AS value FROM g" for r, c, x in ((0, 0, "s"), (0, 1, "-q"), (1, 0, "-q"), (1, 1, "p")))
    share = lambda seed: f"((x * 7919 + r * 104729 + {1299709 + seed * 15485863}) % 1000003 + 0.5::DOUBLE) / 1000003"
    grid = "(SELECT unnest(range(n1)) AS x FROM sizes), (SELECT CAST(unnest(range(2)) AS INTEGER) AS r)"
    out["init_normal"] = f"{P}, {sizes()} SELECT CAST(x AS INTEGER) AS idx, r, round(sqrt(-2 * ln({share(0)})) * cos(2 * pi() * ({share(1)})), 6) AS value FROM {grid}"
    out["init_uniform"] = f"{P}, {sizes()} SELECT CAST(x AS INTEGER) AS idx, r, round(-1 + 2 * ((x * 7919 + r * 104729 + 1299709) % 1000003) / 1000003::DOUBLE, 6) AS value FROM {grid}"
    out["rescale_events"] = f"WITH {TENSORS['events']} SELECT i0, i1, i2, round((y - min(y) OVER ()) / (max(y) OVER () - min(y) OVER ()) * 4 + 1, 6) AS y FROM cells"
    out["support_purchases"] = f"{P}, c AS (SELECT * FROM cells WHERE i0 IN (SELECT i0 FROM cells GROUP BY i0 HAVING count(*) >= 12)) SELECT i0, i1, i2, round(y, 6) AS y FROM c WHERE i1 IN (SELECT i1 FROM c GROUP BY i1 HAVING count(*) >= 8)"
    out["sample_uniform"] = f"{P}, {OBS} SELECT obs_id, i0, i1, i2 FROM obs ORDER BY (obs_id * 48271 + 11) % 2147483647, obs_id LIMIT 1000"
    hashed = ", ".join(f"CAST(((id * {7919 + 2 * k} + {k * 104729}) % 1000003) % {n} AS INTEGER) AS i{k}" for k, n in enumerate((40, 30, 20, 10)))
    out["synthetic_uniform"] = f"SELECT i0, i1, i2, i3, avg(y) AS y FROM (SELECT {hashed}, 1.0::DOUBLE + id % 5 AS y FROM (SELECT unnest(range((SELECT count(*) FROM orders))) AS id)) GROUP BY ALL"
    other = lambda m, r: f"(1 + 7.0::DOUBLE * ((x * 7919 + {r * 104729 + m * 1299709 + 15485863}) % 7) / 7.0::DOUBLE)"
    inner = lambda u, v: " + ".join(" * ".join(f"(SELECT sum({u(m, r)} * {v(m, c)}) FROM (SELECT unnest(range(n{m})) AS x FROM sizes))" for m in range(3)) for r in range(RANK) for c in range(RANK))
    own = lambda m, r: entry(m, r, "x")
    out["true_rmse"] = f"{P}, {sizes()} SELECT round(sqrt((({inner(own, own)}) - 2 * ({inner(own, other)}) + ({inner(other, other)})) / (n0::DOUBLE * n1 * n2)), 6) AS rmse FROM sizes"
    out["errors_rollup"] = f"{P}, {OBS}, e AS (SELECT i2, CAST(floor(i0 / 1000) AS INTEGER) AS part, {guess()} - y AS e FROM obs WHERE (obs_id * 7919 + 13) % 100 >= 90) SELECT i2, part, count(*) AS cells, round(avg(abs(e)), 6) AS mae, round(sqrt(avg(e * e)), 6) AS rmse FROM e GROUP BY ROLLUP (i2, part)"
    liked = lambda r: f"({entry(0, r, 'c')} * {entry(2, r, '(c % 7)')} * {entry(1, r, 'x')})"
    ideal = "list_sum(list_transform(range(1, least(wanted, 500) + 1), lambda p: 1 / log2(p + 1)))"
    out["ranking_measures"] = f"""{P}, {OBS}, {sizes()}, q AS (SELECT DISTINCT i0 AS c FROM cells WHERE i0 % 100 = 0),
ranked AS (SELECT c AS pattern, x AS idx, row_number() OVER (PARTITION BY c ORDER BY {' + '.join(liked(r) for r in range(RANK))} DESC, x) AS rank FROM q, (SELECT unnest(range(n1)) AS x FROM sizes)),
rel AS (SELECT DISTINCT i0 AS pattern, i1 AS idx FROM obs WHERE (obs_id * 7919 + 13) % 100 >= 90 AND i0 % 100 = 0),
joined AS (SELECT pattern, count(*) AS wanted, count(rank) AS hits, coalesce(sum(1 / log2(rank + 1)), 0) AS gain FROM rel LEFT JOIN (SELECT * FROM ranked WHERE rank <= 500) USING (pattern, idx) GROUP BY pattern)
SELECT pattern, hits, round(hits / 500, 6) AS precision, round(hits / wanted, 6) AS recall, round(gain / {ideal}, 6) AS ndcg FROM joined"""
    out["anomaly_window"] = f"WITH {TENSORS['events']}, h AS (SELECT i1, i2, avg({guess()} - y) AS e FROM cells GROUP BY i1, i2), m AS (SELECT i1, i2, round(e - avg(e) OVER (PARTITION BY i1 ORDER BY i2 ROWS BETWEEN 24 PRECEDING AND 1 PRECEDING), 6) AS moved FROM h) SELECT i1, i2, moved, place FROM (SELECT *, CAST(row_number() OVER (PARTITION BY i1 ORDER BY abs(moved) DESC, i2) AS INTEGER) AS place FROM m WHERE moved IS NOT NULL) WHERE place <= 3"
    out["early_stop_updates"] = f"WITH {TENSORS['trade']}, n AS (SELECT count(*) AS n FROM cells) SELECT CAST(k AS INTEGER) AS tenths, CAST(2 * n + 2 * greatest(1, floor(k / 10.0::DOUBLE * n)) AS BIGINT) AS updates FROM n, (SELECT unnest(range(1, 11)) AS k)"
    mean = lambda f: f"list_sum(list_transform(range(1, 65), lambda j: {f}))"
    out["confusion_clusters"] = f"""WITH e AS (SELECT row_number() OVER () AS id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
m AS (SELECT label AS predicted, list(a ORDER BY j) AS w FROM (SELECT label, j, avg(v[j]) AS a FROM e, (SELECT unnest(range(1, 65)) AS j) GROUP BY label, j) GROUP BY label),
s AS (SELECT id, label, predicted, round({mean('v[j] * w[j]')} / (sqrt({mean('v[j] * v[j]')}) * sqrt({mean('w[j] * w[j]')})), 9) AS score FROM e, m),
b AS (SELECT label, predicted, row_number() OVER (PARTITION BY id ORDER BY score DESC, predicted) AS place FROM s)
SELECT label, predicted, count(*) AS n FROM b WHERE place = 1 GROUP BY label, predicted"""
    out["baseline_constant"] = f"{P} SELECT round(sqrt(avg(power(y - 3, 2))), 6) AS rmse FROM cells"
    out["baseline_mean"] = f"{P} SELECT round(stddev_pop(y), 6) AS rmse FROM cells"
    out["baseline_bias"] = f"{P}, m AS (SELECT avg(y) AS mu FROM cells), g AS (SELECT y, mu + avg(y - mu) OVER (PARTITION BY i0) + avg(y - mu) OVER (PARTITION BY i1) + avg(y - mu) OVER (PARTITION BY i2) AS guess FROM cells, m) SELECT round(sqrt(avg(power(y - guess, 2))), 6) AS rmse FROM g"
    out["item_knn"] = f"WITH {TENSORS['trade']}, e AS (SELECT i0, i1, avg(y) AS y FROM cells GROUP BY i0, i1), p AS (SELECT a.i1 AS a, b.i1 AS b, count(*) AS common, sum(a.y * b.y) / sqrt(sum(a.y * a.y) * sum(b.y * b.y)) AS cosine FROM e a JOIN e b ON a.i0 = b.i0 AND a.i1 <> b.i1 GROUP BY 1, 2), k AS (SELECT *, CAST(row_number() OVER (PARTITION BY a ORDER BY round(cosine, 9) DESC, common DESC, b) AS INTEGER) AS rank FROM p WHERE common >= 2) SELECT a, b, common, round(cosine, 6) AS cosine, rank FROM k WHERE rank <= 3"
    w = lambda r: f"({entry(0, r, '3')} * {entry(2, r, '5')})"
    scored = f"SELECT CAST(x AS INTEGER) AS idx, CAST({' + '.join(f'{entry(1, r, chr(120))} * {w(r)}' for r in range(RANK))} AS DOUBLE) AS score FROM (SELECT unnest(range(n1)) AS x FROM sizes)"
    out["recommend_topk"] = f"{P}, {sizes()} SELECT idx, score, CAST(row_number() OVER (ORDER BY score DESC, idx) AS INTEGER) AS rank FROM ({scored}) ORDER BY score DESC, idx LIMIT 10"
    out["recommend_unseen"] = f"{P}, {sizes()} SELECT idx, score, CAST(row_number() OVER (ORDER BY score DESC, idx) AS INTEGER) AS rank FROM ({scored}) WHERE idx NOT IN (SELECT i1 FROM cells WHERE i0 = 3 AND i2 = 5) ORDER BY score DESC, idx LIMIT 10"
    placed = " + ".join(f"{entry(1, r, 'x')} * ({entry(0, r, '3')} * {entry(2, r, '5')} * {entry(3, r, '7')})" for r in range(RANK))
    out["recommend_places"] = f"WITH {TENSORS['places']}, sizes AS (SELECT max(i1) + 1 AS n1 FROM cells), s AS (SELECT CAST(x AS INTEGER) AS idx, CAST({placed} AS DOUBLE) AS score FROM (SELECT unnest(range(n1)) AS x FROM sizes)) SELECT idx, score, CAST(row_number() OVER (ORDER BY score DESC, idx) AS INTEGER) AS rank FROM s WHERE idx NOT IN (SELECT i1 FROM cells WHERE i0 = 3 AND i2 = 5 AND i3 = 7) ORDER BY score DESC, idx LIMIT 10"
    per = lambda r: f"({entry(0, r, 'c')} * {entry(2, r, '(c % 7)')} * {entry(1, r, 'x')})"
    out["recommend_all"] = f"{P}, {sizes()}, s AS (SELECT CAST(c AS INTEGER) AS pattern, CAST(x AS INTEGER) AS idx, CAST({' + '.join(per(r) for r in range(RANK))} AS DOUBLE) AS score FROM (SELECT unnest(range(n1)) AS x FROM sizes), (SELECT unnest(range(0, n0, 100)) AS c FROM sizes)) SELECT pattern, idx, score, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY pattern ORDER BY score DESC, idx) AS INTEGER) AS rank FROM s) WHERE rank <= 3"
    dots = lambda a, b: " + ".join(f"{entry(1, r, a)} * {entry(1, r, b)}" for r in range(RANK))
    out["similar_topk"] = f"{P}, {sizes()}, r AS (SELECT unnest(range(n1)) AS x FROM sizes), s AS (SELECT q.x AS query, r.x AS idx, round(({dots('r.x', 'q.x')}) / (sqrt({dots('r.x', 'r.x')}) * sqrt({dots('q.x', 'q.x')})), 9) AS score FROM r, r q WHERE q.x % 100 = 0 AND r.x <> q.x) SELECT CAST(query AS INTEGER) AS query, CAST(idx AS INTEGER) AS idx, score, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY query ORDER BY score DESC, idx) AS INTEGER) AS rank FROM s) WHERE rank <= 5"
    product = lambda a, b: f"list_sum(list_transform(range(1, 65), lambda i: {a}[i] * {b}[i]))"
    out["similar_embeddings"] = f"WITH e AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings), q AS (SELECT vec_id AS query_id, v AS w FROM e WHERE vec_id % 100 = 0), s AS (SELECT query_id, vec_id, round({product('v', 'w')} / (sqrt({product('v', 'v')}) * sqrt({product('w', 'w')})), 9) AS score FROM e, q WHERE vec_id <> query_id) SELECT query_id, vec_id, round(score, 6) AS score, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s) WHERE rank <= 5"
    out["anomaly_events"] = f"WITH {TENSORS['events']}, e AS (SELECT i0, i1, i2, y - {guess()} AS e FROM cells), g AS (SELECT i1, avg(e) AS m, stddev_pop(e) AS s FROM e GROUP BY i1) SELECT i0, i1, i2, round((e - m) / s, 6) AS z FROM e JOIN g USING (i1) ORDER BY abs((e - m) / s) DESC, i0, i1, i2 LIMIT 20"
    out["drift_slices"] = f"{P}, {sizes()}, f AS (SELECT x, {entry(2, 0, 'x')} AS a, {entry(2, 1, 'x')} AS b FROM (SELECT unnest(range(n2)) AS x FROM sizes)) SELECT CAST(g.x AS INTEGER) AS idx, round(sqrt(power(g.a - f.a, 2) + power(g.b - f.b, 2)), 6) AS moved FROM f JOIN f g ON g.x = f.x + 1"
    counted = lambda name: f"SELECT '{name}' AS tensor, count(*) AS n, [max(i0) + 1, max(i1) + 1, max(i2) + 1] AS sizes FROM (WITH {TENSORS[name]} SELECT * FROM cells)"
    out["cost_table"] = f"WITH t AS ({' UNION ALL '.join(map(counted, ('purchases', 'trade', 'events')))}), r AS (SELECT *, list_min([x FOR x IN sizes IF x > 16]) AS rotor FROM t) SELECT tensor, CAST(rotor AS INTEGER) AS rotor_rows, CAST(4 * n AS DOUBLE) AS cpu, CAST(72 * rotor AS DOUBLE) AS rotate, CAST(4 * list_max([x FOR x IN sizes IF x <> rotor]) AS DOUBLE) AS publish, CAST(4 * list_sum(sizes) AS DOUBLE) AS shuffle_all FROM r"
    fewest = "SELECT 3 AS k, least(a, b, c) AS n FROM s UNION ALL SELECT 4, least(a, b, c, d) FROM s UNION ALL SELECT 5, least(a, b, c, d, e) FROM s"
    out["barrier_table"] = f"WITH s AS (SELECT count(DISTINCT l_linenumber) AS a, count(DISTINCT o_orderpriority) AS b, count(DISTINCT l_returnflag) AS c, count(DISTINCT l_partkey) AS d, count(DISTINCT l_suppkey) AS e FROM {SALES}), t AS (SELECT DISTINCT k, least(n, m) AS m FROM ({fewest}), (SELECT unnest([2, 4, 8]) AS m)) SELECT CAST(k AS INTEGER) AS tensor_order, CAST(m AS INTEGER) AS slots, CAST(k - 1 AS INTEGER) AS ring, CAST((k - 1) * m AS INTEGER) AS rounds, CAST(power(m, k - 1) AS INTEGER) AS strata FROM t"
    ordered = f"WITH t AS ({' UNION ALL '.join(map(counted, ('purchases', 'trade', 'events')))}), r AS (SELECT tensor, CAST(n AS DOUBLE) AS n, sizes, list_sort(sizes) AS s FROM t)"
    out["space_table"] = f"{ordered}, a AS (SELECT *, list_min([x FOR x IN s IF x > 16]) AS rotor, CASE WHEN s[2] > 16 THEN s[3] ELSE s[2] END AS anchor, list_sum(s) AS total FROM r) SELECT tensor, round(n * 2 / 18 + total * 4 / 18, 3) AS divided, round(n * 2 / 18 + (rotor + anchor) * 4 / 18 + (total - rotor - anchor) * 4, 3) AS replicated FROM a"
    digits = lambda x: f"CAST(printf('%.6e', {x}) AS DOUBLE)"
    gap, wide = "power(need / n, 0.25)", "CAST(greatest(sizes[1], sizes[2] * sizes[3]) AS DOUBLE)"
    out["theory_bounds"] = f"{ordered}, b AS (SELECT tensor, n, sizes, CAST(s[3] AS DOUBLE) AS size, {wide} AS wide, (27 + 9 * s[3]) * ln(power(s[3], 1.5)) AS need FROM r) SELECT tensor, CAST(n AS BIGINT) AS n, {digits(gap)} AS gap, {digits(f'{gap} + 2 / sqrt(n) + 5 / sqrt(power(size, 3))')} AS rmse, {digits('need')} AS need, {digits('(27 + 9 * size) * ln(240.0::DOUBLE)')} AS covering, {digits('power(wide, 1.2) * 3 * 2.01 * ln(wide)')} AS unfolding, {digits('sqrt(sizes[1]) * sqrt(sizes[2]) * sqrt(sizes[3]) * 0.030301')} AS perturbation FROM b"
    out["updates_pivot"] = f"WITH {TENSORS['trade']}, n AS (SELECT count(*) AS n FROM cells) SELECT CAST(c AS INTEGER) AS cycle, CAST(CASE WHEN c = 0 THEN n ELSE floor(0.4::DOUBLE * n) END AS BIGINT) AS s0, CAST(CASE WHEN c = 0 THEN n ELSE floor(0.4::DOUBLE * n) END AS BIGINT) AS s1 FROM n, (SELECT unnest(range(4)) AS c)"
    modes = lambda name: f"SELECT '{name}' AS tensor, CAST(max(i0) + 1 AS DOUBLE) AS a, CAST(max(i1) + 1 AS DOUBLE) AS b, CAST(max(i2) + 1 AS DOUBLE) AS c FROM (WITH {TENSORS[name]} SELECT * FROM cells)"
    out["storage_table"] = f"SELECT tensor, CAST(printf('%.6e', 10.0 * (a + b + c) / (a * b * c)) AS DOUBLE) AS ratio FROM ({' UNION ALL '.join(map(modes, ('purchases', 'trade', 'events')))})"
    out["stream_moments"] = "SELECT user_id, count(value) AS n, round(avg(value), 6) AS mean, round(var_pop(value), 4) AS variance FROM events WHERE value IS NOT NULL GROUP BY user_id"
    out["last_event"] = "SELECT p.event_id, round(v.value, 6) AS value FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'view' GROUP BY user_id, ts) v ON p.user_id = v.user_id AND p.ts >= v.ts"
    out["events_after"] = "WITH e AS (SELECT user_id, event_type, epoch(date_trunc('second', ts)) AS at FROM events) SELECT e.event_type, count(*) AS pairs FROM e JOIN e s ON e.user_id = s.user_id AND s.event_type = 'signup' AND e.at >= s.at AND e.at < s.at + 21600 GROUP BY e.event_type"
    out["cp_score_arrow"] = out["cp_predict"]
    out["cell_parts"] = f"{P} SELECT i2, component, CAST(sum(part) AS DOUBLE) AS part FROM (" + " UNION ALL ".join(f"SELECT i2, {r} AS component, {' * '.join(entry(m, r) for m in range(3))} AS part FROM cells" for r in range(RANK)) + ") GROUP BY i2, component"
    out["heavy_rows"] = f"{P} SELECT i2 AS idx, count(*) AS n FROM cells GROUP BY i2 HAVING count(*) >= 0.0125 * (SELECT count(*) FROM cells)"
    core = [(f"SELECT * FROM c{k} WHERE i0 IN (SELECT i0 FROM c{k} GROUP BY i0 HAVING count(*) >= 18)", f"SELECT * FROM d{k} WHERE i1 IN (SELECT i1 FROM d{k} GROUP BY i1 HAVING count(*) >= 26)") for k in range(12)]
    out["support_core"] = f"{P}, c0 AS (SELECT * FROM cells), " + ", ".join(f"d{k} AS MATERIALIZED ({a}), c{k + 1} AS MATERIALIZED ({b})" for k, (a, b) in enumerate(core)) + " SELECT i0, i1, i2, round(y, 6) AS y FROM c12"
    out["incremental_absorb"] = f"{P}, {OBS}, h AS (SELECT (obs_id * 7919 + 13) % 100 AS h FROM obs) SELECT CAST(step AS INTEGER) AS step, count(*) AS cells FROM h, (SELECT unnest([0, 1, 2, 3]) AS step) WHERE h < 70 + 10 * step GROUP BY step"
    out["stream_degrees"] = "SELECT user_id, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS events, round(sum(value), 4) AS total FROM events GROUP BY 1, 2"
    out["stream_sessions"] = "WITH o AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM o) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS began, count(*) AS events FROM s GROUP BY user_id, n"
    out["stream_dedup"] = "SELECT event_type, count(DISTINCT event_id) AS events FROM events GROUP BY event_type"
    return out
