"""What trained queries and workloads must show, as numbers; SQL has no closed form for them."""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from margin_engine.functions.text import term_bucket, term_counts, tokens
from margin_engine.operators import distributed, measure, models
from margin_engine.operators import dual as dl
from margin_engine.plans import methods, registry, workloads  # noqa: F401
from margin_engine.sources import frames
from margin_engine.sources.tables import read, work_folder


def rows_of(spark, sf, name):
    return [r.asDict() for r in registry.QUERIES[name](spark, sf).collect()]


def test_trained_queries(spark, sf):
    ring = {r["kernel"]: r["auc"] for r in rows_of(spark, sf, "ring_gaussian_wins")}
    assert ring["gaussian"] > 0.97 and abs(ring["linear"] - 0.5) < 0.15
    (quality,) = rows_of(spark, "/root/testdata/sf0.01", "auc_quality_ok")
    assert quality["auc"] > 0.95 and quality["sv_count"] <= 500
    (control,) = rows_of(spark, "/root/testdata/sf0.01", "control_at_chance")
    assert abs(control["auc"] - 0.5) < 0.15
    assert all(abs(r["achieved"] - r["wanted"]) < 0.04 for r in rows_of(spark, sf, "outlier_rate_achieved"))
    for r in rows_of(spark, sf, "eta_bounds"):
        assert r["outlier_share"] <= r["eta"] + 1 / r["n"] and r["vector_share"] >= r["eta"] - 1 / r["n"]


def test_solver_queries(spark, sf):
    for r in rows_of(spark, sf, "kkt_certificate"):
        assert r["max_violation"] <= 1e-3 and r["off_constraint"] < 1e-6 and r["outside_bounds"] < 1e-9
    shrink = rows_of(spark, "/root/testdata/sf0.01", "shrink_active")
    by = {m: [r for r in shrink if r["method"] == m] for m in ("shrinking", "all")}
    assert min(r["active"] for r in by["shrinking"]) < by["shrinking"][0]["active"] == min(r["active"] for r in by["all"])
    assert by["shrinking"][0]["objective"] == pytest.approx(by["all"][0]["objective"], rel=1e-3)
    trace = rows_of(spark, sf, "eps_update_trace")
    assert all(r["due"] is None or r["epsilon"] == pytest.approx(r["due"]) for r in trace)
    tried = rows_of(spark, sf, "eps_argmin")
    best = min(tried, key=lambda r: (r["residual"], r["round"]))
    assert all(r["picked"] == best["epsilon"] for r in tried)


def test_builds_over_all_rows(spark, sf):
    rounds = rows_of(spark, sf, "linear_rounds")
    assert rounds[-1]["percent_correct"] > 99 and max(r["working_set"] for r in rounds) <= 2_000
    (tree,) = rows_of(spark, sf, "cascade")
    assert tree["percent_correct"] > 95
    state = rows_of(spark, sf, "linear_state")
    assert state[-1]["gap"] < 0.02 and state[-1]["gap"] <= state[0]["gap"] and all(r["primal"] >= r["dual"] - 1e-6 for r in state)


def test_parts_with_state_reach_the_optimum_of_one_block(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(600, 3))
    y = np.sign(x @ [1.0, -2.0, 0.5] + 0.3 * rng.normal(size=600) + 0.2)
    df = spark.createDataFrame([(str(i), [float(v) for v in a], float(b)) for i, (a, b) in enumerate(zip(x, y))], "row_id string, x array<double>, y double")
    model, trace = distributed.fit_linear_state(df, 0.05, work_folder(spark, "t"), rows_per_part=150, rounds=40, tol=2e-3)
    w, b, s = dl.linear_coordinates(x, y, 0.05, tol=1e-4)
    assert trace[-1]["gap"] <= 2e-3 and np.allclose([*model.weights[0], model.bias[0]], [*w, b], atol=0.1)
    full, steps = distributed.fit_full_scan(df, "gaussian", 1.0, 1.0, rounds=3, first=20, add=20)
    assert steps[-1]["working_set"] <= 40 + 3 * 20 and measure.accuracy(full.predict(df.withColumn("y", F.col("y").cast("int")))).first()[0] > 85


def test_samples_are_whole_and_widths_per_class(spark):
    df = spark.range(12_000).selectExpr("cast(id as string) as row_id", "array(cast(id % 101 as double), cast(id % 7 as double)) as x", "case when id % 101 < 50 then -1 else 1 end as y")
    assert models.fit_binary(df, models.Options(kernel="linear", complexity=1.0, linear_passes=5)).facts["1"]["rows"] == 12_000
    assert models.fit_binary(df, models.Options(kernel="gaussian", complexity=1.0, max_sv=50)).facts["1"]["rows"] == 10_000
    three = df.withColumn("y", F.when(F.col("y") < 0, "a").when(F.get("x", F.lit(0)) < 60, "b").otherwise("c")).limit(1_500)
    m = models.fit_multiclass(three, models.Options(kernel="gaussian", complexity=5.0, max_sv=60))
    assert len(set(m.facts["sigmas"])) > 1 and len(m.sigma) == len(m.vectors) and measure.accuracy(models.predict_multiclass(m, three)).first()[0] > 90


def test_terms_are_counted_in_the_row(spark):
    texts = ["The the THE cat, cat-dog", "", None, "123 !", "a " * 5000 + "b", "Ünï x"]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "i int, t string")
    got = {r.i: None if r.e is None else {e.b: e["count"] for e in r.e} for r in df.select("i", term_counts(F.col("t"), 97).alias("e")).collect()}
    place = {r.w: r.b for r in df.select(F.explode(tokens(F.col("t"))).alias("w")).select("w", term_bucket(F.col("w"), 97).alias("b")).collect()}
    for i, t in enumerate(texts):
        want = Counter(place[w] for w in re.findall("[a-z]+", (t or "").lower()))
        assert (got[i] or {}) == want


def test_workloads_show_what_they_must(spark, sf):
    scaling = rows_of(spark, sf, "w03_build_scaling")
    assert {r["rows_used"] for r in scaling if r["method"] == "linear"} == {r["n"] for r in scaling} and max(r["n"] for r in scaling) == frames.line_ring(spark, sf).count()
    assert all(r["rows_used"] <= 10_000 and r["sv"] <= 200 for r in scaling if r["method"] == "gaussian_active")
    sizes = {r["method"]: r for r in rows_of(spark, sf, "w07_active_learning")}
    assert sizes["active"]["sv"] < sizes["none"]["sv"] and sizes["active"]["percent_correct"] > sizes["random_subset"]["percent_correct"] - 2
    dims = {r["tables"]: r for r in rows_of(spark, sf, "w10_dimensions")}
    assert dims["star"]["dims"] > 100 > dims["fact"]["dims"] and dims["star"]["auc"] > dims["fact"]["auc"]
    loo = rows_of(spark, sf, "w14_loo_bounds")
    assert loo[-1]["method"].startswith("descent") and loo[-1]["radius_margin"] + loo[-1]["sv_share"] <= loo[0]["radius_margin"] + loo[0]["sv_share"]
    strategies = {(r["dataset"], r["strategy"]): r for r in rows_of(spark, sf, "w17_multiclass")}
    assert strategies["language", "ova"]["percent_correct"] > 85 and strategies["language", "ova"]["builds"] <= strategies["language", "ovo"]["builds"]


def test_scored_column_and_one_class_of_known(spark, sf):
    got = {(r["l_returnflag"], r["n"], r["top"]) for r in rows_of(spark, sf, "w18_embedding")}
    want = {tuple(r) for r in methods.scored(spark, sf).where("margin > 3").groupBy("l_returnflag").agg(F.count(F.lit(1)), F.round(F.max("margin"), 6)).collect()}
    assert got == want
    parts = {r["bad"]: r for r in rows_of(spark, "/root/testdata/sf0.01", "one_class_known_rest")}
    assert parts[True]["outlier_share"] > parts[False]["outlier_share"]
    known = frames.doc_one_class(spark, sf)
    assert known.count() == read(spark, sf, "documents").count()


def test_regression_workload_has_its_controls(spark, sf):
    by = {(r["dataset"], r["method"]): r for r in rows_of(spark, sf, "w02_regression")}
    assert by["line_charge", "estimates"]["rmse"] < 0.5 * by["line_charge", "mean_only"]["rmse"]
    assert by["control_order_total", "estimates"]["rmse"] > 0.9 * by["control_order_total", "mean_only"]["rmse"]
    assert by["part_price", "grid"]["builds"] == 2 * 3 * 2 * 3 + 1
