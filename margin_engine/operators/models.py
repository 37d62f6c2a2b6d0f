"""Models built from bounded samples: classification, regression, one-class.

Input frames carry ``row_id``, ``x`` (array<double>) and ``y``. A build scans the data for
its sample and estimates, and then solves in one grouped task per model (class, fold
or grid point), so many models are built in parallel and the sample
does not pass through the driver; what comes back is the model, whose size the sample or ``max_sv`` bounds.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.operators import dual as dl
from margin_engine.operators import estimate as es
from margin_engine.operators import prep, sample, score


@dataclass
class Options:
    """What a build may be told; None means estimated.

    A build's sample holds ``total`` rows at most and ``per_value`` of a target value (or interval). ``pool`` bounds what active
    learning chooses from, ``one_class_rows`` the one-class sample. ``most_rows`` is the caller's own, further bound for builds
    without active learning, linear ones included; by default there is none.
    """

    kernel: str | None = None
    sigma: float | None = None
    complexity: float | None = None
    epsilon: float | None = None
    class_weights: dict | None = None
    active: bool = True
    pool: int = 10_000
    max_sv: int = 500
    total: int = 500_000
    per_value: int = 50_000
    most_rows: int | None = None
    one_class_rows: int = 1_000
    scale: bool = True
    order: str = "desc"
    tol: float = 1e-2
    outlier_rate: float | None = None
    eta: float | None = None
    choice: str = "smooth"
    shrink_after: int | None = 5
    cache_mb: int = 40
    seed: str = "build"
    hash_mode: str = "portable"
    linear_passes: int = 200

    def rows(self, kernel: str) -> int:
        """Rows of a classification sample."""
        return min(self.total, self.pool if self.active and kernel != "linear" else self.most_rows or self.total)


@dataclass
class Model:
    """Support vectors with signed multipliers, or coefficients, for every class key."""

    kind: str
    kernel: str
    sigma: float | list[float]
    complexity: float
    epsilon: float
    labels: list
    scale: list[tuple[float, float]] | None
    bias: list[float]
    vectors: np.ndarray
    coefficients: np.ndarray
    weights: np.ndarray | None = None
    calibration: tuple[float, float] | None = None
    facts: dict = field(default_factory=dict)

    @property
    def sv_count(self) -> int:
        return 0 if self.weights is not None else len(self.vectors)

    def features(self) -> F.Column:
        x = F.col("x")
        return prep.scale_array("x", self.scale) if self.scale else x

    def score(self, df: DataFrame, out: str = "margin") -> DataFrame:
        """``df`` with margins: a double, or an array with one per class."""
        scaled = df.withColumn("scaled_x", self.features())
        if self.kind == "one_class" and self.kernel == "linear":
            scaled = scaled.withColumn("scaled_x", prep.unit(F.col("scaled_x")))
        if self.weights is not None:
            parts = [score.dense_margin(F.col("scaled_x"), list(w), b) for w, b in zip(self.weights, self.bias, strict=True)]
            scored = scaled.withColumn(out, F.array(*parts) if len(parts) > 1 else parts[0])
        else:
            coef = self.coefficients if len(self.bias) > 1 else self.coefficients[:, 0]
            scored = score.kernel_margins(scaled, self.vectors, coef, np.array(self.bias), self.kernel, np.asarray(self.sigma, float), "scaled_x", out)
        return scored.drop("scaled_x")

    def predict(self, df: DataFrame) -> DataFrame:
        scored = self.score(df)
        if self.kind == "regression":
            return scored.withColumn("f", F.col("margin"))
        if len(self.bias) == 1:
            return scored.withColumn("predicted", F.when(F.col("margin") >= 0, 1).otherwise(-1))
        return scored.withColumn("predicted", F.element_at(score.prediction_set(F.col("margin"), self.labels, 1), 1)["label"])

    def save(self, path: str, spark: SparkSession) -> None:
        """meta (one row), and vectors or coefficients, as Parquet."""
        meta = {k: v for k, v in asdict(self).items() if k not in ("vectors", "coefficients", "weights")}
        spark.createDataFrame([(json.dumps(meta, default=str),)], "meta string").write.mode("overwrite").parquet(f"{path}/meta")
        rows = [(i, [float(a) for a in c], [float(a) for a in v]) for i, (c, v) in enumerate(zip(self.coefficients, self.vectors, strict=True))] if self.weights is None else [(i, [float(a) for a in w], []) for i, w in enumerate(self.weights)]
        spark.createDataFrame(rows, "place int, coefficients array<double>, x array<double>").write.mode("overwrite").parquet(f"{path}/{'sv' if self.weights is None else 'coef'}")

    def details(self, spark: SparkSession, names: list[str]) -> DataFrame:
        """Coefficients by attribute name, largest first (linear models)."""
        rows = [(str(c), n, float(w)) for c, ws in zip(self.labels, self.weights, strict=True) for n, w in zip(names, ws, strict=True)]
        return spark.createDataFrame(rows, "class_key string, feature_name string, weight double").orderBy(F.abs("weight").desc(), "feature_name")


def load(path: str, spark: SparkSession) -> Model:
    meta = json.loads(spark.read.parquet(f"{path}/meta").first()[0])
    meta["scale"] = [tuple(s) for s in meta["scale"]] if meta["scale"] else None
    meta["calibration"] = tuple(meta["calibration"]) if meta["calibration"] else None
    linear = meta["kernel"] == "linear" and meta["kind"] in ("binary", "ova")
    rows = spark.read.parquet(f"{path}/{'coef' if linear else 'sv'}").orderBy("place").collect()
    c = np.array([r["coefficients"] for r in rows])
    return Model(**meta, vectors=np.zeros((0, 0)) if linear else np.array([r["x"] for r in rows]), coefficients=np.zeros((0, 0)) if linear else c, weights=c if linear else None)


def solve_block(x: np.ndarray, y: np.ndarray, kind: str, o: Options, kernel: str, sigma: float, c: float, eps: float) -> tuple[np.ndarray, np.ndarray, float, np.ndarray | None, dict]:
    """(vectors, signed multipliers, bias, linear weights or None, facts): one bounded build."""
    k = dl.Kernel(kernel, sigma)
    kw = {"tol": o.tol, "choice": o.choice, "shrink_after": o.shrink_after, "cache_bytes": o.cache_mb << 20}
    if kind == "binary":
        w = {int(a): float(b) for a, b in (o.class_weights or {}).items()}
        if len(np.unique(y)) < 2:
            return x[:0], np.zeros(0), float(y[0]) if len(y) else 0.0, np.zeros(x.shape[1]) if kernel == "linear" else None, {"rounds": 0}
        if kernel == "linear":
            weights, bias, s = dl.linear_coordinates(x, y, c, w, tol=max(o.tol, 1e-2), shrink_after=o.shrink_after, most=o.linear_passes)
            return x[:0], np.zeros(0), bias, weights, {"rounds": s.rounds, "sv": int((s.beta > 0).sum()), "rows": len(y)}
        if o.active:
            s = dl.active_learning(x, y, c, k, o.max_sv, tol=o.tol, weights=w)
        else:
            s = dl.decompose(dl.binary(x, y, c, w), k, **kw)
        coef = s.beta * y
    elif kind == "regression":
        s = dl.decompose(dl.regression(x, y, c, eps), k, **(kw | {"tol": o.tol * max(1e-9, float(y.std()))}))
        coef = s.beta[: len(y)] - s.beta[len(y) :]
    else:
        s = dl.decompose(dl.one_class(x, c), k, **(kw | {"tol": 1e-5}))
        coef = s.beta
        s.bias += es.inside_slack(s.bias)
    used = np.abs(coef) > 1e-12
    return x[used], coef[used], s.bias, None, {"rounds": s.rounds, "sv": int(used.sum()), "rows": len(y), "swaps": s.swaps, "evaluations": k.evaluations, "objective": s.objective}


_OUT = "class_key string, bias double, weights array<double>, coefficient array<double>, vectors array<array<double>>, facts string"


def _solve_groups(rows: DataFrame, kind: str, o: Options, kernel: str) -> list:
    """One grouped task per ``class_key``; ``rows``: class_key, row_id, x, y, c, eps, sigma."""

    def run(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values("row_id")
        x, y = np.array(t["x"].tolist(), dtype=float), t["y"].to_numpy(float)
        v, a, b, w, facts = solve_block(x, y, kind, o, kernel, float(t["sigma"].iloc[0]), float(t["c"].iloc[0]), float(t["eps"].iloc[0]))
        return pd.DataFrame({"class_key": [t["class_key"].iloc[0]], "bias": [b], "weights": [None if w is None else w.tolist()], "coefficient": [a.tolist()], "vectors": [v.tolist()], "facts": [json.dumps(facts)]})

    return rows.groupBy("class_key").applyInPandas(run, _OUT).orderBy("class_key").collect()


def _assemble(found: list, kind: str, kernel: str, sigma: float | list[float], c: float, eps: float, labels: list, scale) -> Model:
    d = max([len(v) for r in found for v in r["vectors"][:1]] + [len(r["weights"] or []) for r in found] + [0])
    facts = {r["class_key"]: json.loads(r["facts"]) for r in found}
    linear = kernel == "linear" and kind in ("binary", "ova")
    if linear:
        return Model(kind, kernel, sigma, c, eps, labels, scale, [r["bias"] for r in found], np.zeros((0, d)), np.zeros((0, 0)), np.array([r["weights"] for r in found]), facts=facts)
    vectors = np.array([v for r in found for v in r["vectors"]], float).reshape(-1, d)
    if isinstance(sigma, list):  # one per model: every vector has its model's width
        sigma = [s for s, r in zip(sigma, found, strict=True) for _ in r["vectors"]]
    coef, at = np.zeros((len(vectors), len(found))), 0
    for j, r in enumerate(found):
        coef[at : at + len(r["coefficient"]), j] = r["coefficient"]
        at += len(r["coefficient"])
    return Model(kind, kernel, sigma, c, eps, labels, scale, [r["bias"] for r in found], vectors, coef, facts=facts)


def _prepared(df: DataFrame, o: Options) -> tuple[DataFrame, list | None, int]:
    first = df.select(F.size("x")).first()
    d = first[0] if first else 0
    if not o.scale or not d:
        return df, None, d
    stats = prep.fit_scale_array(df, "x", d)
    return df.withColumn("x", prep.scale_array("x", stats)), stats, d


def fit_binary(df: DataFrame, o: Options | None = None) -> Model:
    """Scale, choose the kernel, estimate its width and the factor, sample, build."""
    o = o or Options()
    data, stats, d = _prepared(df, o)
    kernel = o.kernel or es.kernel_choice(d)
    picked = sample.stratified(data.select("row_id", "x", "y"), "y", ["row_id"], o.rows(kernel), o.per_value, o.seed, o.hash_mode).drop("rank").persist()
    sigma = o.sigma or (es.scalar(es.sigma_classification(picked, order=o.order)) if kernel == "gaussian" else 1.0)
    c = o.complexity or es.scalar(es.complexity(picked, kernel, sigma, order=o.order))
    rows = picked.select(F.lit("1").alias("class_key"), "row_id", "x", F.col("y").cast("double").alias("y"), F.lit(c).alias("c"), F.lit(0.0).alias("eps"), F.lit(float(sigma)).alias("sigma"))
    found = _solve_groups(rows, "binary", o, kernel)
    picked.unpersist()
    return _assemble(found, "binary", kernel, sigma, c, 0.0, [1], stats)


def fit_multiclass(df: DataFrame, o: Options | None = None, strategy: str = "ova") -> Model:
    """One model per class against the rest ('ova') or per pair of classes ('ovo'), all in parallel tasks."""
    o = o or Options()
    data, stats, d = _prepared(df, o)
    kernel = o.kernel or es.kernel_choice(d)
    picked = sample.stratified(data.select("row_id", "x", "y"), "y", ["row_id"], o.total, o.per_value, o.seed, o.hash_mode).drop("rank").persist()
    labels = sorted(r[0] for r in picked.select("y").distinct().collect())
    parts = []
    keys = [(v, None) for v in labels] if strategy == "ova" else [(a, b) for i, a in enumerate(labels) for b in labels[i + 1 :]]
    sigmas = []
    for a, b in keys:
        if b is None:
            pool = sample.pool_one_vs_all(picked, "y", a, ["row_id"], o.rows(kernel), o.seed, o.hash_mode).select("row_id", "x", F.col("target").alias("y"))
        else:
            pool = picked.where(F.col("y").isin(a, b)).select("row_id", "x", F.when(F.col("y") == F.lit(a), 1).otherwise(-1).alias("y"))
            pool = sample.stratified(pool, "y", ["row_id"], o.rows(kernel), o.per_value, o.seed, o.hash_mode).drop("rank")
        sigmas.append(float(o.sigma or (es.scalar(es.sigma_classification(pool, order=o.order)) if kernel == "gaussian" else 1.0)))
        c = o.complexity or es.scalar(es.complexity(pool, kernel, sigmas[-1], order=o.order))
        key = str(a) if b is None else f"{a}|{b}"
        parts.append(pool.select(F.lit(key).alias("class_key"), "row_id", "x", F.col("y").cast("double").alias("y"), F.lit(c).alias("c"), F.lit(0.0).alias("eps"), F.lit(sigmas[-1]).alias("sigma")))
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionByName(p)
    found = {r["class_key"]: r for r in _solve_groups(rows, "binary", o, kernel)}
    picked.unpersist()
    ordered = [found[str(a) if b is None else f"{a}|{b}"] for a, b in keys]
    model = _assemble(ordered, "ova", kernel, sigmas if kernel == "gaussian" else 1.0, 0.0, 0.0, labels, stats)
    model.kind = strategy if strategy == "ova" or kernel != "linear" else "ova"
    model.facts["sigmas"] = sigmas
    model.facts["strategy"], model.facts["pairs"] = strategy, [list(k) for k in keys]
    return model


def predict_multiclass(model: Model, df: DataFrame) -> DataFrame:
    """Largest margin, or most pairwise votes (ties: larger summed margin, then label order)."""
    if model.facts.get("strategy") != "ovo":
        return model.predict(df)
    scored = model.score(df)
    m, votes, sums = F.col("margin"), {v: F.lit(0) for v in model.labels}, {v: F.lit(0.0) for v in model.labels}
    for j, (a, b) in enumerate(model.facts["pairs"]):
        f = F.get(m, F.lit(j)) if len(model.bias) > 1 else m
        votes[a], votes[b] = votes[a] + (f >= 0).cast("int"), votes[b] + (f < 0).cast("int")
        sums[a], sums[b] = sums[a] + f, sums[b] - f
    ranked = F.array_sort(F.array(*[F.struct((-votes[v]).alias("o"), (-sums[v]).alias("s"), F.lit(v).alias("label")) for v in model.labels]))
    return scored.withColumn("predicted", F.element_at(ranked, 1)["label"])


@dataclass
class Drawn:
    """What builds on one regression sample share: its rows (scaled and persisted), the scale and the number of places."""

    rows: DataFrame
    scale: list[tuple[float, float]] | None
    dims: int


def draw_regression(df: DataFrame, o: Options | None = None) -> Drawn:
    """The interval-balanced sample that ``fit_regression`` builds on; rows without a target are not drawn."""
    o = o or Options()
    data, stats, d = _prepared(df, o)
    known = data.select("row_id", "x", "y").where("y is not null")
    picked = sample.stratified_regression(known, "y", ["row_id"], min(o.most_rows or o.per_value, o.per_value), min(o.total, 500_000), salt=o.seed, mode=o.hash_mode)
    return Drawn(picked.select("row_id", "x", "y").persist(), stats, d)


def fit_regression(df: DataFrame, o: Options | None = None, hold: int = 500, drawn: Drawn | None = None) -> Model:
    """Interval-balanced sample, C = 3 sd, width from random pairs, insensitivity by the held-aside search.

    ``drawn`` is the sample, if several builds share it; its caller then releases it.
    """
    o = o or Options()
    own = drawn is None
    drawn = drawn or draw_regression(df, o)
    picked, stats = drawn.rows, drawn.scale
    kernel = o.kernel or es.kernel_choice(drawn.dims)
    sigma = o.sigma or (es.scalar(es.sigma_regression(picked, order=o.order)) if kernel == "gaussian" else 1.0)
    c = o.complexity or es.scalar(es.complexity_regression(df))
    eps = o.epsilon
    if eps is None:
        small = sample.random_sample(picked, 2 * hold, "eps", ["row_id"])
        small = small.withColumn("held", F.pmod(F.xxhash64("row_id"), F.lit(2)) == 0)
        trace = es.epsilon_trace(small, kernel, sigma, c).orderBy("residual", "round").first()
        eps = float(trace["epsilon"]) if trace else 0.0
    rows = picked.select(F.lit("1").alias("class_key"), "row_id", "x", F.col("y").cast("double").alias("y"), F.lit(c).alias("c"), F.lit(eps).alias("eps"), F.lit(float(sigma)).alias("sigma"))
    found = _solve_groups(rows, "regression", o, kernel)
    if own:
        picked.unpersist()
    return _assemble(found, "regression", kernel, sigma, c, eps, [1], stats)


def fit_one_class(df: DataFrame, o: Options | None = None) -> Model:
    """Unit sphere for linear models; the factor from ``eta`` or from a search for the outlier rate."""
    o = o or Options()
    data, stats, d = _prepared(df, o)
    kernel = o.kernel or es.kernel_choice(d)
    if kernel == "linear":
        data = data.withColumn("x", prep.unit(F.col("x")))
    picked = sample.random_sample(data.select("row_id", "x"), min(o.total, o.one_class_rows), o.seed, ["row_id"], o.hash_mode).persist()
    sigma = o.sigma or (es.scalar(es.sigma_regression(picked, order=o.order)) if kernel == "gaussian" else 1.0)
    n = picked.count()
    c = o.complexity or (1.0 / (o.eta * n) if o.eta else None)

    def run(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values("row_id")
        x = np.array(t["x"].tolist(), dtype=float)
        cc = c if c else es.outlier_rate_search(x, o.outlier_rate or 0.1, kernel, sigma)[0]
        v, a, b, w, facts = solve_block(x, np.ones(len(x)), "one_class", o, kernel, sigma, cc, 0.0)
        return pd.DataFrame({"class_key": ["1"], "bias": [b], "weights": [None], "coefficient": [a.tolist()], "vectors": [v.tolist()], "facts": [json.dumps(facts | {"c": cc})]})

    found = picked.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(run, _OUT).collect()
    picked.unpersist()
    cc = json.loads(found[0]["facts"])["c"]
    return _assemble(found, "one_class", kernel, sigma, cc, 0.0, [1], stats)


def rank_outliers(model: Model, df: DataFrame, n: int) -> DataFrame:
    """The n least typical rows."""
    return model.score(df).orderBy("margin", "row_id").limit(n)


def fit_sigmoid(margins: np.ndarray, y: np.ndarray, rounds: int = 100) -> tuple[float, float]:
    """(a, b) of 1 / (1 + exp(a m + b)) by maximum likelihood with smoothed targets and damped Newton steps."""
    p, q = float((y > 0).sum()), float((y <= 0).sum())
    t = np.where(y > 0, (p + 1) / (p + 2), 1 / (q + 2))
    a, b = 0.0, float(np.log((q + 1) / (p + 1)))

    def loss(a: float, b: float) -> float:
        z = a * margins + b
        return float((t * z + np.logaddexp(0, -z)).sum())

    now = loss(a, b)
    for _ in range(rounds):
        z = a * margins + b
        r = 1 / (1 + np.exp(np.clip(z, -500, 500)))
        g = np.array([(margins * (t - r)).sum(), (t - r).sum()])
        d = r * (1 - r)
        h = np.array([[(margins**2 * d).sum(), (margins * d).sum()], [(margins * d).sum(), d.sum()]]) + 1e-10 * np.eye(2)
        step, size = np.linalg.solve(h, g), 1.0
        while size > 1e-6 and loss(a - size * step[0], b - size * step[1]) > now:
            size /= 2
        a, b = a - size * step[0], b - size * step[1]
        then = loss(a, b)
        if now - then < 1e-9:
            break
        now = then
    return a, b


def calibrate(model: Model, held: DataFrame, most: int = 5_000) -> Model:
    """Fit the probability curve on at most ``most`` held-aside rows."""
    t = model.score(sample.random_sample(held, most, "calibrate", ["row_id"])).select("margin", "y").toPandas()
    model.calibration = fit_sigmoid(t["margin"].to_numpy(float), t["y"].to_numpy(float))
    return model
