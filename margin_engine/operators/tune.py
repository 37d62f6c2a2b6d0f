"""Parameter searches the estimates are compared with: grids, refinements, patterns, bounds.

Grid points and folds are rows; every (point, fold) pair is one grouped task over the same
bounded training sample, so a search of any size is one Spark job and the driver sees
one score per point.
"""

from __future__ import annotations

import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from margin_engine.functions.hashing import bucket
from margin_engine.operators import dual as dl

#: Rows that a search copies to each of its tasks at most.
MOST_TRAIN = 50_000
_POINT = "point int, c double, sigma double, epsilon double"


def grid(spark, cs: list[float], sigmas: list[float], epsilons: list[float] = (0.1,)) -> DataFrame:
    rows = [(i, float(c), float(s), float(e)) for i, (c, s, e) in enumerate(itertools.product(cs, sigmas, epsilons))]
    return spark.createDataFrame(rows, _POINT)


def folds(df: DataFrame, n: int, ids: tuple[str, ...] = ("row_id",), salt: str = "fold") -> DataFrame:
    return df.withColumn("fold", bucket(salt, *ids, buckets=n).cast("int"))


def evaluate(points: DataFrame, train: DataFrame, kind: str, kernel: str, hold_out: int | None = None) -> DataFrame:
    """(point, c, sigma, epsilon, score, builds): mean score over folds (accuracy, or minus RMSE).

    ``train`` carries ``fold`` and holds at most ``MOST_TRAIN`` rows (it goes to every task); ``hold_out`` evaluates on that one fold only.
    """
    if (held := train.count()) > MOST_TRAIN:
        raise ValueError(f"{held} training rows go to every point's task; take a sample of at most {MOST_TRAIN}")
    all_folds = train.select("fold").distinct() if hold_out is None else train.select("fold").where(F.col("fold") == hold_out).distinct()
    tasks = points.crossJoin(all_folds.withColumnRenamed("fold", "held")).withColumn("task", F.concat_ws(":", "point", "held"))
    rows = tasks.crossJoin(F.broadcast(train.select("row_id", "x", F.col("y").cast("double").alias("y"), "fold")))

    def run(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values("row_id")
        p = t.iloc[0]
        x, y, held = np.array(t["x"].tolist(), float), t["y"].to_numpy(), (t["fold"] == t["held"]).to_numpy()
        f = fit_and_margin(x[~held], y[~held], x[held], kind, kernel, p["c"], p["sigma"], p["epsilon"])
        score = float((np.where(f >= 0, 1, -1) == y[held]).mean()) if kind == "binary" else -float(np.sqrt(((f - y[held]) ** 2).mean()))
        return pd.DataFrame({"point": [int(p["point"])], "c": [p["c"]], "sigma": [p["sigma"]], "epsilon": [p["epsilon"]], "score": [score]})

    each = rows.groupBy("task").applyInPandas(run, f"{_POINT}, score double")
    return each.groupBy("point", "c", "sigma", "epsilon").agg(F.avg("score").alias("score"), F.count(F.lit(1)).alias("builds"))


def fit_and_margin(x, y, xv, kind: str, kernel: str, c: float, sigma: float, epsilon: float) -> np.ndarray:
    """A plain build (no sampling, no active learning) and its margins on other rows."""
    k = dl.Kernel(kernel, sigma)
    if kind == "binary":
        if len(np.unique(y)) < 2:
            return np.full(len(xv), y[0] if len(y) else 0.0)
        s = dl.decompose(dl.binary(x, y, c), k, tol=1e-2, most_rounds=300)
        coef = s.beta * y
    else:
        s = dl.decompose(dl.regression(x, y, c, epsilon), k, tol=1e-2 * max(1e-9, float(y.std())), most_rounds=300)
        coef = s.beta[: len(y)] - s.beta[len(y) :]
    used = np.abs(coef) > 1e-12
    return k.block(xv, x[used]) @ coef[used] + s.bias if used.any() else np.full(len(xv), s.bias)


def best(scores: DataFrame) -> dict:
    """The best point, and ``all_builds``: how many builds the search made. One row per point reaches the driver."""
    rows = [r.asDict() for r in scores.collect()]
    return min(rows, key=lambda r: (-r["score"], r["c"], r["sigma"])) | {"all_builds": sum(r["builds"] for r in rows)}


def grid_search(train: DataFrame, cs, sigmas, epsilons=(0.1,), kind="binary", kernel="gaussian", hold_out=None) -> dict:
    return best(evaluate(grid(train.sparkSession, cs, sigmas, epsilons), train, kind, kernel, hold_out))


def coarse_to_fine(train: DataFrame, cs, sigmas, kind="binary", kernel="gaussian", coarse: DataFrame | None = None, fine: int = 3, hold_out=None) -> dict:
    """A coarse pass (on a sample, if given), then a finer grid around its best point on everything."""
    first = grid_search(coarse or train, cs, sigmas, kind=kind, kernel=kernel, hold_out=hold_out)
    around = lambda v, values: list(v * np.geomspace(0.5, 2.0, fine)) if len(values) > 1 else [v]
    second = grid_search(train, around(first["c"], cs), around(first["sigma"], sigmas), kind=kind, kernel=kernel, hold_out=hold_out)
    return max(first, second, key=lambda r: r["score"]) | {"all_builds": first["all_builds"] + second["all_builds"]}


def refine(train: DataFrame, c: tuple[float, float], sigma: tuple[float, float], rounds: int = 3, steps: int = 3, kind="binary", kernel="gaussian", hold_out=None) -> dict:
    """Repeat a small grid in a box that halves (in logarithms) around the best point."""
    found, builds = None, 0
    for _ in range(rounds):
        at = grid_search(train, np.geomspace(*c, steps), np.geomspace(*sigma, steps), kind=kind, kernel=kernel, hold_out=hold_out)
        builds += at["all_builds"]
        found = at if found is None or at["score"] > found["score"] else found
        shrink = lambda v, box: (v / (box[1] / box[0]) ** 0.25, v * (box[1] / box[0]) ** 0.25)
        c, sigma = shrink(found["c"], c), shrink(found["sigma"], sigma)
    return found | {"all_builds": builds}


def line_search(train: DataFrame, linear_c: float, sigmas, kind="binary", hold_out=None) -> dict:
    """Along the good region's line: for each width, the factor that keeps the best linear one, C = c * sigma**2."""
    spark = train.sparkSession
    rows = [(i, float(linear_c * s * s), float(s), 0.1) for i, s in enumerate(sigmas)]
    return best(evaluate(spark.createDataFrame(rows, _POINT), train, kind, "gaussian", hold_out))


def pattern_search(train: DataFrame, c: float, sigma: float, step: float = 4.0, least: float = 1.3, most: int = 12, kind="binary", kernel="gaussian", hold_out=None) -> dict:
    """Move to the best neighbour in a fixed cross; shrink the cross when none is better."""
    here = grid_search(train, [c], [sigma], kind=kind, kernel=kernel, hold_out=hold_out)
    builds = here["all_builds"]
    for _ in range(most):
        if step < least:
            break
        rows = [(0, here["c"] * step, here["sigma"], 0.1), (1, here["c"] / step, here["sigma"], 0.1), (2, here["c"], here["sigma"] * step, 0.1), (3, here["c"], here["sigma"] / step, 0.1)]
        near = best(evaluate(train.sparkSession.createDataFrame(rows, _POINT), train, kind, kernel, hold_out))
        builds += near["all_builds"]
        if near["score"] > here["score"]:
            here = near
        else:
            step **= 0.5
    return here | {"all_builds": builds}


def loo_bounds(x: np.ndarray, y: np.ndarray, c: float, sigma: float) -> dict[str, float]:
    """Leave-one-out estimates from one build: support-vector share, radius-margin, slack count (Gaussian, R**2 <= 1)."""
    k = dl.Kernel("gaussian", sigma)
    s = dl.decompose(dl.binary(x, y, c), k, tol=1e-3)
    slack = np.maximum(0.0, 1 - y * s.margins)
    norm2 = float((s.beta * y) @ (s.margins - s.bias))
    n = len(y)
    return {"sv_share": float((s.beta > 1e-9).mean()), "radius_margin": norm2 / n, "slack_share": float((2 * s.beta + slack >= 1).mean())}


def loo_exact(x: np.ndarray, y: np.ndarray, c: float, sigma: float) -> float:
    """The true leave-one-out error of a small block."""
    wrong = 0
    for i in range(len(y)):
        keep = np.arange(len(y)) != i
        f = fit_and_margin(x[keep], y[keep], x[i : i + 1], "binary", "gaussian", c, sigma, 0.0)
        wrong += (1 if f[0] >= 0 else -1) != y[i]
    return float(wrong) / len(y)


def loo_regression_bound(x: np.ndarray, y: np.ndarray, c: float, sigma: float, epsilon: float) -> float:
    """Mean of slack + epsilon, plus the multipliers' share (R**2 <= 1)."""
    s = dl.decompose(dl.regression(x, y, c, epsilon), dl.Kernel("gaussian", sigma), tol=1e-3 * max(1e-9, float(y.std())))
    n = len(y)
    slack = np.maximum(0.0, np.abs(y - s.margins) - epsilon)
    return float((slack + epsilon).mean() + (s.beta[:n] + s.beta[n:]).mean())


def loo_descend(x: np.ndarray, y: np.ndarray, c: float, sigma: float, steps: int = 8, rate: float = 0.5) -> tuple[float, float, list[float]]:
    """Descend the slack bound over (log C, log sigma) by finite differences; a step that does not help is halved."""
    at, h, trace = np.log([c, sigma]), 0.2, []
    smooth = lambda v: (lambda b: b["radius_margin"] + b["sv_share"])(loo_bounds(x, y, *np.exp(v)))
    now = smooth(at)
    for _ in range(steps):
        trace.append(now)
        g = np.array([(smooth(at + h * e) - smooth(at - h * e)) / (2 * h) for e in np.eye(2)])
        size = float(np.abs(g).max())
        if size < 1e-6:
            break
        to = at - rate * g / size
        then = smooth(to)
        if then < now:
            at, now = to, then
        else:
            rate /= 2
    trace.append(now)
    return float(np.exp(at[0])), float(np.exp(at[1])), trace


#: Usual public defaults of a stand-alone solver.
def defaults(d: int) -> dict[str, float]:
    return {"c": 1.0, "sigma": float(np.sqrt(d / 2)), "epsilon": 0.1}
