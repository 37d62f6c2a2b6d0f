"""Queries that read whole tables: their rows grow with the table, and certificates see every row."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest

from margin_engine.operators import dual as dl
from margin_engine.operators import models
from margin_engine.plans import methods, preparation, registry  # noqa: F401
from margin_engine.sources.tables import read

KERNELS = [f"kernel_{k}_rows" for k in ("linear", "gaussian", "polynomial", "sigmoid")]


@pytest.mark.parametrize("name", [*KERNELS, "strat_sample_reg_all", "ws_retain_all", "c_est_ova_all", "svr_closed_form", "oneclass_parzen_all", "outlier_topk", "ws_select"])
def test_whole_table_query_equals_sql(spark, sf, name):
    duck = duckdb.connect()
    for t in ("events", "embeddings", "part"):
        duck.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    df = registry.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    cur = duck.execute(registry.ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(str(tuple(r[c] for c in cols)) for r in df.collect()) == sorted(str(tuple(r[names.index(c)] for c in cols)) for r in cur.fetchall())


def test_every_row_interval_and_label_is_in_the_result(spark, sf):
    rows = read(spark, sf, "embeddings").count()
    assert registry.QUERIES["kernel_linear_rows"](spark, sf).count() == 20 * rows
    kept = {r["bin"]: r["kept"] for r in registry.QUERIES["strat_sample_reg_all"](spark, sf).collect()}
    assert sum(kept.values()) == 300 and max(kept.values()) > 15
    assert len(registry.QUERIES["c_est_ova_all"](spark, sf).collect()) == read(spark, sf, "embeddings").select("label").distinct().count()


def test_copies_of_a_row_count_as_often_as_they_are():
    x, m = np.array([[0.1], [0.4], [0.9], [3.0]]), np.array([5, 3, 2, 1])
    k = dl.Kernel("gaussian", 0.5)
    one = dl.decompose(dl.one_class(x, 1 / (0.3 * m.sum()), m), k, tol=1e-8)
    all_ = dl.decompose(dl.one_class(np.repeat(x, m, axis=0), 1 / (0.3 * m.sum())), k, tol=1e-8)
    assert np.allclose(np.repeat(one.margins, m), all_.margins, atol=1e-5) and abs(one.beta.sum() - 1) < 1e-9


def test_one_class_sample_is_as_large_as_asked(spark):
    df = spark.range(2_500).selectExpr("cast(id as string) as row_id", "array(cast(id % 97 as double)) as x")
    small, large = (models.fit_one_class(df, models.Options(kernel="gaussian", sigma=1.0, eta=1.0, one_class_rows=n)) for n in (1_000, 2_500))
    assert (len(small.coefficients), len(large.coefficients)) == (1_000, 2_500)
