"""Builds that look at every row, a bounded one, and the facade for ML pipelines.

``fit_cascade`` solves parts of the data in parallel and merges their support vectors in a
tree; every row is in one part. ``fit_linear_state`` gives every row a multiplier, adds
up what all of them say in a scan a round, and goes on until the gap between its two objectives closes. ``fit_full_scan`` scores
all rows each round and adds the violators nearest to the boundary. ``fit_linear_rounds`` is a sample build: it scores all rows with
the current coefficients, takes rows that violate worse than the mean into a bounded working set
(in hash order, cut to the number that is added), and refines; every round is one scan, so rounds are capped and opt-in, and
violators that the cap leaves out are counted in its trace. The bounded working sets of the last two pass through the driver.
"""

from __future__ import annotations

import json

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.ml import Estimator
from pyspark.ml import Model as MlModel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from margin_engine.functions.hashing import bucket, order_key
from margin_engine.operators import dual as dl
from margin_engine.operators import models, sample, score


#: So many parts are merged into one on every level of the cascade.
MERGED = 4


def fit_cascade(df: DataFrame, kernel: str, sigma: float, c: float, parts: int = 8, rows_per_part: int = 2_000) -> models.Model:
    """Support vectors of hash-dealt parts, merged and solved again in a tree, then one final solve over them.

    There are at least ``parts`` parts, and as many as hold all rows with about ``rows_per_part``
    each. A part of one label only passes all its rows on. Rows above a part's margin
    are dropped for good, so the result is near the optimum over all rows; its size, and
    that of the last merges, follow the number of support vectors. Rows equal in x and y are one variable whose bound is
    the sum of theirs, which leaves the optimum as it is; parts are counted and dealt out over these.
    """
    data = df.groupBy("x", F.col("y").cast("double").alias("y")).agg(F.min("row_id").alias("row_id"), F.count(F.lit(1)).alias("copies")).persist()
    parts = max(parts, -(-data.count() // rows_per_part))
    o = models.Options(kernel=kernel, active=False)
    held = data.withColumn("part", bucket("part", "row_id", buckets=parts).cast("int"))

    def solved(t: pd.DataFrame, **more) -> tuple[np.ndarray, np.ndarray, dl.Solution]:
        x, y = np.array(t["x"].tolist(), float), t["y"].to_numpy(float)
        problem = dl.binary(x, y, c)
        problem.upper = problem.upper * t["copies"].to_numpy(float)
        return x, y, dl.decompose(problem, dl.Kernel(kernel, sigma), tol=o.tol, **more)

    def vectors(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values("row_id")[["row_id", "x", "y", "copies", "part"]]
        return t if t["y"].nunique() < 2 else t[solved(t)[2].beta > 1e-9]

    def last(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values("row_id")
        if t["y"].nunique() < 2:
            bias, coef, x, facts = float(t["y"].iloc[0]), np.zeros(0), np.zeros((0, 0)), {"rounds": 0}
        else:
            x, y, s = solved(t, choice=o.choice, shrink_after=o.shrink_after, cache_bytes=o.cache_mb << 20)
            used = s.beta > 1e-12
            bias, coef, x, facts = s.bias, (s.beta * y)[used], x[used], {"rounds": s.rounds, "sv": int(used.sum()), "rows": int(t["copies"].sum()), "swaps": s.swaps, "objective": s.objective}
        weights = (coef @ x if len(coef) else np.zeros(len(t["x"].iloc[0]))).tolist() if kernel == "linear" else None
        return pd.DataFrame({"class_key": ["1"], "bias": [bias], "weights": [weights], "coefficient": [coef.tolist()], "vectors": [x.tolist()], "facts": [json.dumps(facts)]})

    while True:
        held = held.groupBy("part").applyInPandas(vectors, "row_id string, x array<double>, y double, copies bigint, part int")
        if parts <= MERGED:
            break
        parts = -(-parts // MERGED)
        held = held.withColumn("part", F.floor(F.col("part") / MERGED).cast("int"))
    found = held.groupBy(F.lit("1").alias("class_key")).applyInPandas(last, models._OUT).collect()
    data.unpersist()
    return models._assemble(found, "binary", kernel, sigma, c, 0.0, [1], None)


def fit_linear_rounds(df: DataFrame, c: float, rounds: int = 5, first: int = 500, add: int = 500, most: int = 5_000, tol: float = 1e-2) -> tuple[models.Model, list[dict]]:
    """Coefficients from a bounded sample that outer rounds over all rows of ``df`` choose; returns the model and one trace entry per round.

    The working set stays within ``most`` rows: satisfied members go first when it is full, and violators
    that find no place are left out. ``unseen`` of a trace entry counts violators outside the working
    set; it is 0 in the last one where the result holds for all rows.
    """
    data = df.select("row_id", "x", F.col("y").cast("double").alias("y"))
    work = sample.stratified(data.withColumn("y", F.col("y").cast("int")), "y", ["row_id"], first, first).select("row_id", "x", F.col("y").cast("double").alias("y"))
    rows = {r["row_id"]: (r["x"], r["y"]) for r in work.collect()}
    trace: list[dict] = []
    weights, bias = None, 0.0
    for k in range(rounds):
        ids = sorted(rows)
        x, y = np.array([rows[i][0] for i in ids], float), np.array([rows[i][1] for i in ids])
        weights, bias, s = dl.linear_coordinates(x, y, c, tol=tol)
        margin = score.dense_margin(F.col("x"), list(weights), bias)
        viol = data.withColumn("violation", F.greatest(F.lit(0.0), 1 - F.col("y") * margin))
        outside = ~F.col("row_id").isin(ids)
        stats = viol.agg(F.avg("violation").alias("mean"), F.max("violation").alias("max"), F.count_if(F.col("violation") > tol).alias("violators"), F.count_if((F.col("violation") > tol) & outside).alias("unseen")).first().asDict()
        trace.append({"round": k, "working_set": len(ids), **stats})
        bar = max(stats["mean"] or 0.0, tol)
        worse = viol.where((F.col("violation") > bar) & outside)
        fresh = worse.orderBy(order_key(f"round{k}", "row_id"), "row_id").limit(add).collect()
        if not fresh and stats["unseen"]:  # none is worse than the mean: any violator will do
            fresh = viol.where((F.col("violation") > tol) & outside).orderBy(order_key(f"round{k}", "row_id"), "row_id").limit(add).collect()
        new = {r["row_id"]: (r["x"], r["y"]) for r in fresh}
        if not new:
            break
        if len(rows) + len(new) > most:
            idle = [i for i, b in zip(ids, s.beta, strict=True) if b <= 0][: len(rows) + len(new) - most]
            for i in idle:
                del rows[i]
        rows |= dict(list(new.items())[: max(0, most - len(rows))])
    found = models.Model("binary", "linear", 1.0, c, 0.0, [1], None, [bias], np.zeros((0, len(weights))), np.zeros((0, 0)), np.array([weights]))
    return found, trace


#: Rows whose own optimum is where ``fit_linear_state`` begins.
FIRST_ROWS = 10_000


def _round_sums(x: np.ndarray, y: np.ndarray, points: np.ndarray, h: float, c: float) -> np.ndarray:
    """Per point: slack, multipliers, slack weighted by them, their squares, support vectors, coefficients, curvature."""
    z, out = x * y[:, None], []
    for slack in (1.0 - z @ points.T).T:
        alpha = c * np.clip(slack / h, 0.0, 1.0)
        band = z[(slack > 0) & (slack < h)]
        out.append(np.concatenate([[np.maximum(slack, 0.0).sum(), alpha.sum(), alpha @ slack, alpha @ alpha, (alpha > 0).sum()], alpha @ z, (band.T @ band).ravel()]))
    return np.array(out)


def _newton_rounds(sums, weights: np.ndarray, h: float, c: float, rounds: int, tol: float) -> tuple[np.ndarray, float, list[dict]]:
    """Coefficients, the ``h`` of their multipliers, and a trace entry per call of ``sums``.

    A call looks at the current coefficients and at three lengths of a Newton step from them; the best of the four is kept. ``h`` falls to a
    quarter where it holds the objectives further apart than the coefficients do.
    """
    d = len(weights)
    reach, lowered, trace, points, best = 1.0, False, [], weights[None, :], (np.inf, weights, h)
    for k in range(rounds):
        at = sums(points, h)
        (slack, alphas, weighted, squares, vectors), came = at[:, :5].T, at[:, 5 : 5 + d]
        half = 0.5 * (points * points).sum(1)
        primal, dual = half + c * slack, alphas - 0.5 * (came * came).sum(1)
        j = int(np.argmin(half + weighted - h / (2 * c) * squares))  # the primal with its hinges rounded over h
        gap = float((primal[j] - dual[j]) / max(primal[j], 1e-12))
        best = min(best, (gap, points[j], h), key=lambda b: b[0])
        trace.append({"round": k, "primal": float(primal[j]), "dual": float(dual[j]), "gap": gap, "sv": int(vectors[j])})
        if gap <= tol:
            break
        off = points[j] - came[j]
        step = np.linalg.solve(np.eye(d) + c / h * at[j, 5 + d :].reshape(d, d), off)
        reach = reach / 64 if len(points) > 1 and j == 0 and not lowered else 1.0
        lowered = bool(c * slack[j] - weighted[j] > 0.5 * off @ off)
        h = h / 4 if lowered else h
        points = points[j] - reach * np.array([[0.0], [1.0], [0.25], [0.0625]]) * step
    return best[1], best[2], trace


def fit_linear_state(df: DataFrame, c: float, folder: str, rows_per_part: int = 50_000, rounds: int = 50, tol: float = 1e-2) -> tuple[models.Model, list[dict]]:
    """Coefficients that every row of ``df`` has a say in; ``folder`` is shared and gets every row's multiplier.

    A row's multiplier rises from 0 to ``c`` while its slack goes from 0 to ``h``. A round is one scan of all rows: every task sums, over blocks
    of ``rows_per_part`` rows at most, what its rows' multipliers add to both objectives, to the coefficients and to their curvature, and
    the driver makes a Newton step of them. The first coefficients are the optimum of ``FIRST_ROWS`` rows of the hash order, found on the driver.
    It ends when the gap between primal and dual objective, both over all rows, is below ``tol`` of the primal; the
    table row_id, x, y, alpha is written then. A missing place of x counts as 0.
    """
    data = df.select("row_id", F.concat("x", F.array(F.lit(1.0))).alias("x"), F.col("y").cast("double").alias("y")).where("x is not null and y is not null")
    first = sample.random_sample(data, FIRST_ROWS, "state", ["row_id"]).collect()
    d = len(first[0]["x"]) if first else 1

    def scan(points: np.ndarray, h: float) -> np.ndarray:
        def run(batches):
            total = 0.0
            for batch in batches:
                x = np.nan_to_num(batch.column(0).flatten().to_numpy(zero_copy_only=False)).reshape(-1, d)
                y = batch.column(1).to_numpy(zero_copy_only=False)
                for at in range(0, len(y), rows_per_part):
                    total = total + _round_sums(x[at : at + rows_per_part], y[at : at + rows_per_part], points, h, c)
            if not np.isscalar(total):
                yield pa.RecordBatch.from_pydict({"s": [total.ravel().tolist()]})

        found = data.select("x", "y").mapInArrow(run, "s array<double>").collect()
        return np.sum([r["s"] for r in found], axis=0).reshape(len(points), -1) if found else np.zeros((len(points), 5 + d + d * d))

    weights, h = np.zeros(d), 2.0
    if first:
        x, y = np.nan_to_num(np.array([r["x"] for r in first], float)), np.array([r["y"] for r in first])
        share = c * data.count() / len(first)
        weights, h, _ = _newton_rounds(lambda points, h: _round_sums(x, y, points, h, share), weights, h, share, 200, tol)
    weights, h, trace = _newton_rounds(scan, weights, h, c, rounds, tol)
    margin = score.dense_margin(F.col("x"), list(weights), 0.0)
    data.withColumn("alpha", F.greatest(F.lit(0.0), F.least(F.lit(1.0), (1 - F.col("y") * margin) / h)) * c).write.mode("overwrite").parquet(f"{folder}/state")
    model = models.Model("binary", "linear", 1.0, c, 0.0, [1], None, [float(weights[-1])], np.zeros((0, d - 1)), np.zeros((0, 0)), weights[None, :-1])
    return model, trace


def fit_full_scan(df: DataFrame, kernel: str, sigma: float, c: float, rounds: int = 5, first: int = 50, add: int = 50, tol: float = 1e-2, unpack=None) -> tuple[models.Model, list[dict]]:
    """Active sampling with a scan of all rows each round: the ``add`` violators nearest to the boundary join the working set (the baseline of a bounded pool).

    ``unpack`` makes dense rows of a block of packed ones, if ``x`` holds such.
    """
    data = df.select("row_id", "x", F.col("y").cast("int").alias("y"))
    held = {r["row_id"]: (r["x"], r["y"]) for r in sample.stratified(data, "y", ["row_id"], first, first).select("row_id", "x", "y").collect()}
    trace: list[dict] = []
    while True:
        ids = sorted(held)
        x, y = np.array([held[i][0] for i in ids], float), np.array([held[i][1] for i in ids], float)
        x = x if unpack is None else unpack(x)
        s = dl.decompose(dl.binary(x, y, c), dl.Kernel(kernel, sigma), tol=tol)
        used = s.beta > 1e-9
        model = models.Model("binary", kernel, sigma, c, 0.0, [1], None, [s.bias], x[used], (s.beta * y)[used][:, None])
        trace.append({"round": len(trace), "working_set": len(ids), "sv": int(used.sum())})
        if len(trace) > rounds:
            return model, trace
        scored = score.kernel_margins(data, model.vectors, model.coefficients[:, 0], s.bias, kernel, sigma, unpack=unpack)
        violators = scored.where((F.col("y") * F.col("margin") < 1 - tol) & ~F.col("row_id").isin(ids))
        fresh = violators.orderBy(F.abs("margin"), "row_id").limit(add).collect()
        if not fresh:
            return model, trace
        held |= {r["row_id"]: (r["x"], r["y"]) for r in fresh}


class MarginClassifier(Estimator):
    """The estimated-parameter classifier as a pipeline stage over row_id, x and y."""

    def __init__(self, options: models.Options | None = None):
        super().__init__()
        self.options = options or models.Options()

    def _fit(self, dataset: DataFrame) -> "MarginModel":
        return MarginModel(models.fit_binary(dataset, self.options))


class MarginRegressor(MarginClassifier):
    def _fit(self, dataset: DataFrame) -> "MarginModel":
        return MarginModel(models.fit_regression(dataset, self.options))


class OneClassMargin(MarginClassifier):
    def _fit(self, dataset: DataFrame) -> "MarginModel":
        return MarginModel(models.fit_one_class(dataset, self.options))


class MarginModel(MlModel):
    def __init__(self, model: models.Model):
        super().__init__()
        self.model = model

    def _transform(self, dataset: DataFrame) -> DataFrame:
        return self.model.predict(dataset)


@udtf(returnType="place int, value double")
class GridPoints:
    """grid_points(low, high, steps): a geometric grid as rows, for use in SQL."""

    def eval(self, low: float, high: float, steps: int):
        for i in range(steps):
            yield i, low * (high / low) ** (i / max(1, steps - 1))


def register(spark) -> None:
    spark.udtf.register("grid_points", GridPoints)


__all__ = ["GridPoints", "MarginClassifier", "MarginModel", "MarginRegressor", "OneClassMargin", "fit_cascade", "fit_full_scan", "fit_linear_rounds", "fit_linear_state", "register"]
