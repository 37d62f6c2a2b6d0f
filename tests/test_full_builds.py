"""Builds over all rows: a row that decides the boundary is found wherever it lies."""

from __future__ import annotations

import random

from margin_engine.operators import distributed


def rows(n):
    """Two far groups, and one negative row close to the positive ones."""
    rng = random.Random(3)
    out = [(f"r{i}", [(1 if i % 2 else -1) * rng.uniform(1, 3)], 1 if i % 2 else -1) for i in range(n)]
    return [*out, ("edge", [0.8], -1)]


def test_cascade_sees_a_row_beyond_the_first_part(spark):
    df = spark.createDataFrame(rows(2_000), "row_id string, x array<double>, y int")
    m = distributed.fit_cascade(df, "gaussian", 0.5, 1e4, parts=1, rows_per_part=100)
    at = {r["row_id"]: r["margin"] for r in m.score(df.where("row_id = 'edge'")).collect()}
    assert at["edge"] < -0.9
    wrong = m.predict(df).where("predicted <> y").count()
    assert wrong == 0


def test_cascade_keeps_parts_of_one_label(spark):
    df = spark.createDataFrame([(f"r{i}", [-1 - i / 400], -1) for i in range(400)] + [("p", [1.0], 1)], "row_id string, x array<double>, y int")
    m = distributed.fit_cascade(df, "linear", 1.0, 1e3, parts=1, rows_per_part=50)
    assert m.predict(df).where("predicted <> y").count() == 0


def test_linear_rounds_look_past_rows_they_hold(spark):
    df = spark.createDataFrame(rows(600), "row_id string, x array<double>, y int")
    m, trace = distributed.fit_linear_rounds(df, 1e4, rounds=12, first=20, add=5)
    assert trace[-1]["unseen"] == 0 and m.predict(df).where("predicted <> y").count() == 0
