"""Queries at sizes where a small table hides what goes wrong."""

from __future__ import annotations

import hashlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from margin_engine.operators import distributed
from margin_engine.operators import dual as dl
from margin_engine.operators import estimate as es
from margin_engine.operators import models, sample
from margin_engine.plans import methods, preparation, registry, workloads  # noqa: F401
from margin_engine.sources import frames
from margin_engine.sources.tables import read, work_folder

LARGE = "/root/testdata/sf0.1"


@pytest.fixture(scope="module")
def many_events(spark, tmp_path_factory):
    """600,000 events whose extremes are few."""
    folder = str(tmp_path_factory.mktemp("events"))
    value = F.when(F.col("id") % 50_000 == 7, 100.0 + F.col("id") / 600_000).otherwise((F.col("id") * 7919 % 30_011) / 1_000)
    spark.range(600_000).select(F.col("id").alias("event_id"), value.alias("value")).write.parquet(f"{folder}/events.parquet")
    return folder


def equal_to_sql(spark, folder, name, tables):
    duck = duckdb.connect()
    for t in tables:
        duck.execute(f"create view {t} as select * from read_parquet('{folder}/{t}.parquet{'/*.parquet' if folder != LARGE else ''}')")
    df = registry.QUERIES[name](spark, folder)
    cols = sorted(df.columns)
    cur = duck.execute(registry.ORACLES[name])
    names = [d[0] for d in cur.description]
    got, want = (sorted(map(str, rows)) for rows in ([tuple(r[c] for c in cols) for r in df.collect()], [tuple(r[names.index(c)] for c in cols) for r in cur.fetchall()]))
    return got == want


def test_scarce_intervals_of_a_large_table(spark, many_events):
    assert equal_to_sql(spark, many_events, "strat_sample_reg", ["events"])
    assert registry.QUERIES["strat_sample_reg"](spark, many_events).count() == 1


def test_width_search_has_rows_on_both_sides_of_a_large_table(spark):
    sides = {r["held"]: r["count"] for r in methods._eps_rows(spark, LARGE).groupBy("held").count().collect()}
    assert sum(sides.values()) == 300 and min(sides.get(True, 0), sides.get(False, 0)) > 100
    tried = registry.QUERIES["eps_argmin"](spark, LARGE).collect()
    assert len(tried) == 8 and {r["picked"] for r in tried} == {min(tried, key=lambda r: (r["residual"], r["round"]))["epsilon"]}


def test_width_trace_of_a_large_table_and_of_one_side(spark):
    trace = registry.QUERIES["eps_update_trace"](spark, LARGE).orderBy("round").collect()
    assert len(trace) == 8 and all(r["due"] is None or r["epsilon"] == pytest.approx(r["due"]) for r in trace)
    one = spark.createDataFrame([("a", [1.0], 2.0, True), ("b", [2.0], 3.0, True)], "row_id string, x array<double>, y double, held boolean")
    assert es.epsilon_trace(one, "gaussian", 1.0, 1.0).collect() == []
    assert es.epsilon_search(np.ones((2, 1)), np.ones(2), np.ones((0, 1)), np.ones(0), "gaussian", 1.0, 1.0) == (0.0, [])


def test_every_interval_of_a_large_table(spark, many_events):
    assert equal_to_sql(spark, many_events, "strat_sample_reg_all", ["events"])


def test_large_sample_is_the_bottom_of_the_hash_order(spark):
    rows = [hashlib.md5(f"s|{i}".encode()).hexdigest() for i in range(30_000)]
    want = {i for _, i in sorted((h, str(i)) for i, h in enumerate(rows))[:12_000]}
    assert {r["id"] for r in sample.random_sample(spark.range(30_000).selectExpr("cast(id as string) as id"), 12_000, "s", ["id"]).collect()} == want


def test_every_row_has_a_multiplier_and_many_blocks_end_as_one(spark):
    df = spark.range(20_000).selectExpr("cast(id as string) as row_id", "array(cast(id * 37 % 101 as double) / 101, cast(id * 11 % 89 as double) / 89) as x").selectExpr("row_id", "x", "case when x[0] + x[1] + (cast(row_id as int) % 7 - 3) / 10D > 1 then 1D else -1D end as y")
    folder = work_folder(spark, "t")
    m, trace = distributed.fit_linear_state(df, 0.01, folder, rows_per_part=20, rounds=12, tol=1e-3)
    assert trace[-1]["gap"] <= 1e-3
    state = spark.read.parquet(f"{folder}/state").toPandas()
    assert len(state) == 20_000 and state["alpha"].between(0, 0.01).all()
    came = (state["alpha"] * state["y"]).to_numpy() @ np.array(state["x"].tolist())
    assert np.allclose(came, [*m.weights[0], m.bias[0]], atol=0.5)


def test_cascade_deals_out_different_rows(spark):
    """6,000 copies of 60 rows are 60 rows with a hundredfold bound: one part holds them, and the model is that of all."""
    df = spark.range(6_000).selectExpr("cast(id as string) as row_id", "array(cast(id % 60 as double) / 10) as x", "case when id % 60 < 25 or id % 60 = 40 then 1 else -1 end as y")
    m = distributed.fit_cascade(df, "gaussian", 1.0, 0.01, parts=1, rows_per_part=60)
    x = np.arange(60)[:, None] / 10
    y = np.where((np.arange(60) < 25) | (np.arange(60) == 40), 1.0, -1.0)
    whole = dl.decompose(dl.binary(x, y, 1.0), dl.Kernel("gaussian", 1.0), tol=1e-4)
    got = {round(r["x"][0], 4): r["margin"] for r in m.score(df.limit(60)).collect()}
    assert m.facts["1"]["rows"] >= m.sv_count and m.sv_count <= 60
    assert all(abs(got[round(float(v[0]), 4)] - f) < 0.05 for v, f in zip(x, whole.margins))


def test_largest_coefficients_follow_the_table(spark):
    assert equal_to_sql(spark, LARGE, "coef_topk", ["lineitem"])
    assert {r["feature_name"] for r in registry.QUERIES["coef_topk"](spark, LARGE).collect()} == {"l_quantity", "l_extendedprice"}


def test_grid_spans_the_values_of_a_table(spark):
    assert equal_to_sql(spark, LARGE, "grid_points", ["events"])
    kinds = read(spark, LARGE, "events").select("event_type").distinct().count()
    assert registry.QUERIES["grid_points"](spark, LARGE).count() == 7 * kinds > 0


def test_packed_star_is_the_dense_star_and_its_sample_is_nested(spark, sf):
    star = workloads.Star(spark, sf)
    assert star.rows.count() == frames.line_star(spark, sf).count()
    dense, held = star.dense(star.rows), star.sample(star.rows)
    assert len(dense.first()["x"]) == star.dims > 100 and all(sum(v == 1.0 for v in r["x"][9:]) == 11 for r in dense.limit(50).collect())
    o = models.Options(kernel="gaussian", scale=False, complexity=1.0, sigma=7.7, total=300, max_sv=40)
    a, b = models.fit_binary(dense, o), models.fit_binary(held, o)
    assert np.allclose(a.vectors, b.vectors) and np.allclose(a.coefficients, b.coefficients)
    few = star.rows.limit(200)
    got = sorted(r["m"] for r in star.margins(few, {"m": b}).collect())
    assert np.allclose(got, sorted(r["margin"] for r in b.score(star.dense(few)).collect()))


def test_large_sample_stays_dealt_out(spark):
    """No single task sorts or keeps a large sample; a repeated id changes neither its size nor its keys."""
    df = spark.range(60_000).selectExpr("cast(id % 30000 as string) as id")
    got = sample.random_sample(df, 12_001, "s", ["id"])
    plan = got._jdf.queryExecution().toString()
    assert "TakeOrdered" not in plan and "GlobalLimit" not in plan
    ids = sorted((hashlib.md5(f"s|{i % 30_000}".encode()).hexdigest(), str(i % 30_000)) for i in range(60_000))[:12_001]
    assert sorted(r["id"] for r in got.collect()) == sorted(i for _, i in ids)


def test_regression_builds_share_one_sample(spark, sf):
    df = frames.event_value(spark, sf)
    o = models.Options(kernel="gaussian", most_rows=120, complexity=50.0, epsilon=1.0)
    holed = df.unionByName(df.limit(500).selectExpr("concat('n', row_id) as row_id", "x", "cast(null as double) as y"))
    drawn = models.draw_regression(holed, o)
    assert drawn.rows.count() == 120 and drawn.rows.where("y is null").count() == 0
    drawn.rows.unpersist()
    drawn = models.draw_regression(df, o)
    a, b = models.fit_regression(df, o), models.fit_regression(df, o, drawn=drawn)
    assert np.allclose(a.vectors, b.vectors) and np.allclose(a.coefficients, b.coefficients) and a.scale == b.scale and drawn.rows.is_cached
    drawn.rows.unpersist()


def test_regression_workload_reads_each_table_once(spark, sf, monkeypatch):
    """The source is scanned to store it; what follows reads the stored rows, and each set has one sample."""
    drawn, stored = [], []
    draw, folder = models.draw_regression, workloads.work_folder
    monkeypatch.setattr(models, "draw_regression", lambda df, o: drawn.append(df.inputFiles()) or draw(df, o))
    monkeypatch.setattr(workloads, "work_folder", lambda *a: stored.append(folder(*a)) or stored[-1])
    assert registry.QUERIES["w02_regression"](spark, sf).count() == 12
    assert len(drawn) == len(stored) == 4  # the sets go side by side, in any order
    assert {tuple(at for at in stored if all(at in f for f in files)) for files in drawn} == {(at,) for at in stored}
