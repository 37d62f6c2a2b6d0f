"""The experiment workloads, re-expressed on the given tables.

Each returns its result table; ``queries()`` registers them rows-only, since trained
numbers have no closed form; ``tests/test_workloads.py`` asserts the behaviour that those it runs must show.
Builds by estimates see a whole sample, plain and tuned ones a block whose size stands in the query, as their
cost grows with its square.
"""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pandas as pd
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.functions.hashing import bucket
from margin_engine.operators import dual as dl
from margin_engine.operators import estimate as es
from margin_engine.operators import measure, models, sample, score, tune
from margin_engine.plans.registry import query
from margin_engine.sources import frames
from margin_engine.sources.tables import discard, read, work_folder, write_scores


def split(df: DataFrame, key: str = "row_id") -> tuple[DataFrame, DataFrame]:
    b = bucket("split", key)
    return df.where(b < 7), df.where(b >= 7)


def block(df: DataFrame, most: int, salt: str = "block", standard: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """A bounded sample as arrays, z-scored (for studies of the solver itself)."""
    rows = sample.random_sample(df.select("row_id", "x", "y"), most, salt, ["row_id"]).orderBy("row_id").collect()
    x, y = np.array([r["x"] for r in rows], float), np.array([r["y"] for r in rows], float)
    return ((x - x.mean(0)) / np.maximum(x.std(0), 1e-9) if standard else x), y


class Star:
    """The exploded star (by default 118 places: 9 scaled numbers, 109 flags) in three forms.

    ``rows`` are the joined lines, stored once if ``folder`` is given; one scan of them finds scale and dictionary. ``packed`` rows hold the numbers and one place per
    category, which is how all rows travel; ``dense`` makes 118 places of them, for bounded samples.
    """

    def __init__(self, spark: SparkSession, sf: str, numeric: list[str] = frames.LINE_NUMERIC, cats: list[str] = frames.LINE_CATEGORIES, store: bool = True):
        rows = frames.line_star(spark, sf).select("row_id", "y", *numeric, *cats)
        if store:
            folder = work_folder(spark, "star")
            rows.write.parquet(folder)
            rows = spark.read.parquet(folder)
        self.rows, self.numeric, self.cats = rows, numeric, cats
        found = rows.agg(*[f(c).alias(f"{n}_{c}") for c in numeric for n, f in (("m", F.avg), ("s", F.stddev_samp))], *[F.collect_set(F.col(c).cast("string")).alias(c) for c in cats]).first()
        self.stats = {c: (float(found[f"m_{c}"] or 0.0), float(found[f"s_{c}"] or 0.0) or 1.0) for c in numeric}
        self.places, at = {}, len(numeric)
        for c in cats:
            self.places[c] = {v: at + i for i, v in enumerate(sorted(found[c]))}
            at += len(found[c])
        self.dims = at

    def packed(self, rows: DataFrame) -> DataFrame:
        """row_id, y and x: the scaled numbers, then a category's place each (-1: none)."""
        place = lambda c: F.coalesce(F.try_element_at(F.create_map(*[F.lit(v) for kv in self.places[c].items() for v in kv]), F.col(c).cast("string")), F.lit(-1)) if self.places[c] else F.lit(-1)
        return rows.select("row_id", "y", F.array(*[models.prep.scaled(c, self.stats) for c in self.numeric], *[place(c).cast("double") for c in self.cats]).alias("x"))

    def unpack(self):
        """A function of a block of packed rows, free of this object, so that it can go to tasks."""
        numbers, dims = len(self.numeric), self.dims

        def dense(x: np.ndarray) -> np.ndarray:
            out = np.zeros((len(x), dims))
            out[:, :numbers] = x[:, :numbers]
            places = x[:, numbers:].astype(int)
            row, col = np.nonzero(places >= 0)
            out[row, places[row, col]] = 1.0
            return out

        return dense

    def dense(self, rows: DataFrame) -> DataFrame:
        unpack = self.unpack()

        def spread(x: pd.Series) -> pd.Series:
            return pd.Series(list(unpack(np.array(x.tolist(), float)))) if len(x) else pd.Series([], dtype=object)

        return self.packed(rows).withColumn("x", F.pandas_udf(spread, "array<double>")("x"))

    def sample(self, rows: DataFrame) -> DataFrame:
        """The largest sample a build takes of ``rows`` (``Options``), dense. Samples of one hash order are nested, so every smaller build finds its own rows in it."""
        o = models.Options()
        return self.dense(sample.stratified(rows, "y", ["row_id"], o.total, o.per_value, o.seed, o.hash_mode)).persist()

    def margins(self, rows: DataFrame, found: dict[str, models.Model]) -> DataFrame:
        """y and a margin per model, of all ``rows``, in one scan."""
        out, unpack = self.packed(rows), self.unpack()
        for name, m in found.items():
            v, a = (m.weights, np.ones(1)) if m.weights is not None else (m.vectors, m.coefficients[:, 0])
            out = score.kernel_margins(out, v, a, m.bias[0], m.kernel, m.sigma, "x", name, unpack=unpack)
        return out.select("y", *found).persist()


def line118(spark: SparkSession, sf: str) -> DataFrame:
    """The exploded star as a dense array of 118 places, for bounded samples."""
    star = Star(spark, sf, store=False)
    return star.dense(star.rows)


def dense_terms(spark: SparkSession, sf: str, dims: int) -> DataFrame:
    """Documents as dense unit-length term counts."""
    t = frames.doc_terms(spark, sf, dims)
    places = F.transform(F.sequence(F.lit(0), F.lit(dims - 1)), lambda i: F.coalesce(F.try_element_at(F.map_from_arrays("idx", "val"), i), F.lit(0.0)))
    return t.select("row_id", "text_key", "lang", places.alias("x"))


@query(None)
def w01_classification(spark, sf):
    """Percent correct of estimates, tuned, default and raw builds, and the number of builds each takes."""
    out = []
    sets = [(name, frames.doc_quality(spark, sf, label), "text_key") for name, label in (("doc_quality", "quality"), ("doc_toxic", "toxic"))]
    sets.append(("doc_english", dense_terms(spark, sf, 32).withColumn("y", F.when(F.col("lang") == "en", 1).otherwise(-1)), "text_key"))
    sets.append(("control_embedding", frames.embedding_label(spark, sf).withColumn("y", F.when(F.col("y") < 5, 1).otherwise(-1)), "row_id"))
    for name, df, key in sets:
        train, test = split(df, key)
        train, test = train.select("row_id", "x", "y").persist(), test.select("row_id", "x", "y").persist()
        dims = len(train.first()["x"])
        est = models.fit_binary(train, models.Options(kernel="gaussian"))
        out.append((name, "estimates", measure.accuracy(est.predict(test)).first()[0], 1))
        asc = models.fit_binary(train, models.Options(kernel="gaussian", order="asc"))
        out.append((name, "estimates_asc", measure.accuracy(asc.predict(test)).first()[0], 1))
        scaled = train.withColumn("x", models.prep.scale_array("x", est.scale))
        searched = tune.folds(sample.stratified(scaled, "y", ["row_id"], 600, 600, "grid").drop("rank"), 3)
        best = tune.grid_search(searched, [0.1, 1.0, 10.0, 100.0], [0.5, 1.5, 4.0])
        d = tune.defaults(dims)
        for how, c, s, scale in (("tuned", best["c"], best["sigma"], True), ("default", d["c"], d["sigma"], True), ("raw", d["c"], d["sigma"], False)):
            m = models.fit_binary(train, models.Options(kernel="gaussian", complexity=c, sigma=s, active=False, scale=scale, most_rows=3_000))
            out.append((name, how, measure.accuracy(m.predict(test)).first()[0], best["all_builds"] + 1 if how == "tuned" else 1))
    return spark.createDataFrame(out, "dataset string, method string, percent_correct double, builds int")


@query(None)
def w02_regression(spark, sf):
    """RMSE of estimates against a grid, with an unrelated target as control.

    Each set is stored once with its split, both builds share one sample, and one scan of all test rows measures them.
    The sets do not depend on each other and go side by side, so one's single-task searches run beside another's scans.
    """
    charge = frames.line_charge(spark, sf).withColumn("y", F.col("y") / 1000)
    sets = {"part_price": frames.part_price(spark, sf), "line_charge": charge, "event_value": frames.event_value(spark, sf), "control_order_total": frames.order_total(spark, sf)}
    with ThreadPoolExecutor(len(sets)) as pool:
        made = list(pool.map(inheritable_thread_target(spark)(lambda item: _estimates_and_grid(spark, *item)), sets.items()))
    return spark.createDataFrame([row for rows in made for row in rows], "dataset string, method string, rmse double, builds int")


def _estimates_and_grid(spark: SparkSession, name: str, df: DataFrame) -> list[tuple[str, str, float, int]]:
    """``w02_regression`` for one set."""
    folder = work_folder(spark, "w02")
    df.withColumn("train", bucket("split", "row_id") < 7).write.parquet(folder)
    stored = spark.read.parquet(folder)
    train, test = stored.where("train").drop("train"), stored.where("not train")
    c = es.scalar(es.complexity_regression(train))
    drawn = models.draw_regression(train, models.Options(kernel="gaussian", most_rows=600))
    m = models.fit_regression(train, models.Options(kernel="gaussian", complexity=c, most_rows=600), drawn=drawn)
    scaled = sample.random_sample(train, 400, "grid", ["row_id"]).withColumn("x", models.prep.scale_array("x", m.scale))
    sd, searched = c / 3, tune.folds(scaled, 3).persist()
    best = tune.best(tune.evaluate(tune.grid(spark, [sd, 10 * sd], [0.5, 1.5, 4.0], [0.01 * sd, 0.1 * sd]), searched, "regression", "gaussian"))
    g = models.fit_regression(train, models.Options(kernel="gaussian", complexity=best["c"], sigma=best["sigma"], epsilon=best["epsilon"], most_rows=600), drawn=drawn)
    drawn.rows.unpersist()
    searched.unpersist()
    scored = g.score(m.score(test.select("x", "y"), "estimates"), "grid")
    got = scored.agg(*[F.sqrt(F.avg(F.pow(F.col("y") - F.col(how), 2))).alias(how) for how in ("estimates", "grid")], F.stddev_pop("y").alias("mean_only")).first()
    builds = {"estimates": 9, "grid": best["all_builds"] + 1, "mean_only": 0}  # eight rounds of the search for epsilon, one build
    return [(name, how, float(got[how]), n) for how, n in builds.items()]


#: Rows up to which the plain solver is timed (its cost grows with their square).
PLAIN_ROWS = 4_000


@query(None)
def w03_build_scaling(spark, sf):
    """Build seconds at nested sample sizes up to the whole table (and the sample's cap): ours with both kernels, and a plain solver on the smaller ones.

    The scans that draw a sample of the joined table are the same at every size; they are made once, and their seconds are in every row's.
    """
    star = Star(spark, sf)
    rows = min(star.rows.count(), 500_000)
    began = time.perf_counter()
    df = star.sample(star.rows)
    df.count()
    drawn = time.perf_counter() - began
    sizes = [n for n in (1_000, 4_000, 20_000, 100_000) if n < rows] + [rows]
    out = []
    base = {"scale": False, "complexity": 1.0, "sigma": 7.7}
    for n in sizes:
        builds = {"gaussian_active": models.Options(kernel="gaussian", total=n, max_sv=200, **base), "linear": models.Options(kernel="linear", total=n, linear_passes=20, **base)}
        if n <= PLAIN_ROWS:
            builds["plain_gaussian"] = models.Options(kernel="gaussian", active=False, total=n, choice="top", shrink_after=None, **base)
        for how, o in builds.items():
            began = time.perf_counter()
            m = models.fit_binary(df, o)
            facts = m.facts["1"]
            out.append((n, how, drawn + time.perf_counter() - began, facts["rows"], facts["sv"]))
    df.unpersist()
    return spark.createDataFrame(out, "n int, method string, seconds double, rows_used int, sv int")


@query(None)
def w04_auc(spark, sf):
    """Area under the curve of our and the plain build, both kernels, on all independent rows."""
    star = Star(spark, sf)
    train, test = split(star.rows)
    held, found = star.sample(train), {}
    for kernel in ("linear", "gaussian"):
        plain = models.Options(kernel=kernel, scale=False, active=False, complexity=1.0, sigma=7.7, most_rows=3_000, linear_passes=50)
        for how, o in (("ours", models.Options(kernel=kernel, scale=False, max_sv=400, linear_passes=20)), ("plain", plain)):
            found[f"{kernel}_{how}"] = models.fit_binary(held, o)
    scored = star.margins(test, found)
    out = [(*name.split("_"), measure.auc_exact(scored, margin=name).first()[0], m.facts["1"]["rows"], m.facts["1"]["sv"]) for name, m in found.items()]
    scored.unpersist()
    held.unpersist()
    return spark.createDataFrame(out, "kernel string, method string, auc double, rows_used int, sv int")


@query(None)
def w05_scoring_scaling(spark, sf):
    """Scoring seconds over replicated rows of ``lineitem`` (result discarded): linear model, and a Gaussian one of bounded size."""
    out = [("linear", *scoring_seconds(spark, sf, r)) for r in (1, 2, 4)]
    df = frames.line_ring(spark, sf)
    m = models.fit_binary(df, models.Options(kernel="gaussian", pool=2_000, max_sv=200))
    for r in (1, 2, 4):
        many = df.crossJoin(F.broadcast(spark.range(r).withColumnRenamed("id", "copy")))
        rows, began = df.count() * r, time.perf_counter()
        discard(m.score(many).select("row_id", "copy", "margin"))
        out.append(("gaussian", rows, time.perf_counter() - began))
    return spark.createDataFrame(out, "kernel string, n bigint, seconds double")


@query(None)
def w06_score_and_persist(spark, sf):
    """What scoring takes and what storing its result adds, at growing sizes."""
    out = []
    for copies in (1, 2, 4):
        rows, s = scoring_seconds(spark, sf, copies)
        _, p = scoring_seconds(spark, sf, copies, work_folder(spark, "w06"))
        out.append((rows, s, p, max(0.0, p - s)))
    return spark.createDataFrame(out, "n bigint, score_seconds double, score_and_persist_seconds double, persist_seconds double")


@query(None)
def w07_active_learning(spark, sf):
    """Model size and accuracy on all test rows: active learning, none, a random subset of its size, and active sampling with full scans."""
    from margin_engine.operators import distributed

    star = Star(spark, sf)
    train, test = split(star.rows)
    base = {"kernel": "gaussian", "scale": False, "complexity": 1.0, "sigma": 7.7}
    held = star.sample(train)
    act = models.fit_binary(held, models.Options(pool=3_000, max_sv=400, **base))
    found = {"active": act, "none": models.fit_binary(held, models.Options(active=False, most_rows=3_000, **base)), "random_subset": models.fit_binary(held, models.Options(active=False, most_rows=max(20, act.sv_count), **base))}
    held.unpersist()
    found["full_scan"], _ = distributed.fit_full_scan(star.packed(train), "gaussian", 7.7, 1.0, rounds=4, first=100, add=75, unpack=star.unpack())
    scored = star.margins(test, found)
    right = scored.agg(*[(100 * F.avg(((F.col(how) >= 0) == (F.col("y") == 1)).cast("double"))).alias(how) for how in found]).first()
    scored.unpersist()
    out = [(how, m.sv_count, right[how]) for how, m in found.items()]
    return spark.createDataFrame(out, "method string, sv int, percent_correct double")


@query(None)
def w09_scaling(spark, sf):
    """Raw against scaled numbers, prices among them, everything else estimated: percent correct on all test rows."""
    df = frames.line_star(spark, sf).select("row_id", "y", F.array(*frames.LINE_NUMERIC).alias("x"))
    train, test = split(df.persist())
    out = []
    for how in (True, False):
        m = models.fit_binary(train, models.Options(kernel="gaussian", scale=how, pool=3_000, max_sv=300, complexity=1.0, sigma=None if how else tune.defaults(len(frames.LINE_NUMERIC))["sigma"]))
        out.append(("scaled" if how else "raw", m.sigma, measure.auc_exact(m.score(test)).first()[0], measure.accuracy(m.predict(test)).first()[0]))
    return spark.createDataFrame(out, "numbers string, sigma double, auc double, percent_correct double")


@query(None)
def w10_dimensions(spark, sf):
    """The fact table's own columns against the exploded star of 118 places: dimensions, linear AUC on all test rows, seconds."""
    out = []
    for how, numeric, cats in (("fact", frames.LINE_NUMERIC[:4], frames.LINE_CATEGORIES[:2]), ("star", frames.LINE_NUMERIC, frames.LINE_CATEGORIES)):
        star = Star(spark, sf, numeric, cats)
        train, test = split(star.rows)
        began = time.perf_counter()
        held = star.sample(train)
        m = models.fit_binary(held, models.Options(kernel="linear", scale=False, complexity=1.0, linear_passes=20))
        took = time.perf_counter() - began
        held.unpersist()
        scored = star.margins(test, {"margin": m})
        out.append((how, len(m.weights[0]), measure.auc_exact(scored).first()[0], took))
        scored.unpersist()
    return spark.createDataFrame(out, "tables string, dims int, auc double, seconds double")


@query(None)
def w11_outlier_rate(spark, sf):
    """Gap between the wanted and the achieved outlier rate: search against the fixed fraction."""
    df = frames.event_outlier(spark, sf)
    out = []
    for rate in (0.01, 0.05, 0.1):
        for how, o in (("search", models.Options(outlier_rate=rate)), ("eta", models.Options(eta=rate))):
            m = models.fit_one_class(df, o)
            got = measure.outlier_rate(m.score(df)).first()[0]
            out.append((rate, how, got, abs(got - rate)))
    return spark.createDataFrame(out, "wanted double, method string, achieved double, gap double")


@query(None)
def w12_unbalanced(spark, sf):
    """Recall of a rare class: random sample, stratified sample, stratified with weights."""
    df = frames.line_rare(spark, sf).persist()
    train, test = split(df)
    out = []
    for how in ("random", "stratified", "weighted"):
        t = sample.random_sample(train, 1000, "rare", ["row_id"]) if how == "random" else train
        o = models.Options(kernel="gaussian", scale=False, complexity=10.0, sigma=1.0, pool=1000, active=False, most_rows=1000, class_weights={1: 5.0, -1: 1.0} if how == "weighted" else None)
        r = {x["y"]: x["recall"] for x in measure.recall(models.fit_binary(t, o).predict(test)).collect()}
        out.append((how, r.get(1, 0.0), r.get(-1, 0.0)))
    return spark.createDataFrame(out, "sample string, rare_recall double, common_recall double")


@query(None)
def w13_working_sets(spark, sf):
    """Sort-free against worst-first working sets; shrinking and cache sizes: rounds, swaps, kernel evaluations, optimum."""
    star = Star(spark, sf, store=False)
    x, y = block(star.dense(sample.random_sample(star.rows, 1200, "block", ["row_id"])), 1200, standard=False)
    out = []
    for how, kw in (("smooth", {}), ("top", {"choice": "top"}), ("no_shrinking", {"shrink_after": None}), ("small_cache", {"cache_bytes": 1 << 20})):
        k = dl.Kernel("gaussian", 5.0)
        s = dl.decompose(dl.binary(x, y, 1.0), k, size=100, **kw)
        out.append((how, s.rounds, s.swaps, k.evaluations, s.objective))
    return spark.createDataFrame(out, "method string, rounds int, swaps int, evaluations bigint, objective double")


@query(None)
def w15_sigma(spark, sf):
    """Width from class distances against the square root of the dimension."""
    train, test = split(frames.line_ring(spark, sf))
    out = []
    for how, s in (("estimate", None), ("sqrt_d", es.sigma_sqrt_d(2))):
        m = models.fit_binary(train, models.Options(kernel="gaussian", sigma=s, pool=2000))
        out.append((how, m.sigma, measure.accuracy(m.predict(test)).first()[0], m.sv_count))
    return spark.createDataFrame(out, "method string, sigma double, percent_correct double, sv int")


@query(None)
def w16_epsilon(spark, sf):
    """The width found on a small and on a larger sample."""
    df = frames.line_charge(spark, sf).withColumn("y", F.col("y") / 1000)
    out = []
    for n in (200, 600):
        x, y = block(df, n)
        eps, trace = es.epsilon_search(x[::2], y[::2], x[1::2], y[1::2], "gaussian", 2.0, 90.0)
        out.append((n, eps, min(t[2] for t in trace)))
    return spark.createDataFrame(out, "rows int, epsilon double, residual double")


@query(None)
def w17_multiclass(spark, sf):
    """One against all and one against one on the language of documents and the speaker of messages (hashed words, linear)."""
    out = []
    for name, df, key in (("language", dense_terms(spark, sf, 64).withColumn("y", F.col("lang")), "text_key"), ("role", frames.conversation_role(spark, sf), "row_id")):
        train, test = split(df.select("row_id", key if key != "row_id" else F.lit(0).alias("k"), "x", "y").persist(), key)
        for how in ("ova", "ovo"):
            m = models.fit_multiclass(train, models.Options(kernel="linear", complexity=10.0, scale=False, linear_passes=50), how)
            out.append((name, how, measure.accuracy(models.predict_multiclass(m, test)).first()[0], len(m.bias)))
    return spark.createDataFrame(out, "dataset string, strategy string, percent_correct double, builds int")


@query(None)
def w18_embedding(spark, sf):
    """Scoring inside a stored result: the scores of all lines are written as a column, clustered by it, and a threshold read back through the scan's own filter."""
    from margin_engine.plans.methods import scored

    path = work_folder(spark, "w18")
    write_scores(scored(spark, sf).select("l_orderkey", "l_linenumber", "l_returnflag", "margin"), path, "margin", ["l_returnflag"])
    return spark.read.parquet(path).where("margin > 3").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.max("margin"), 6).alias("top"))


@query(None)
def w14_loo_bounds(spark, sf):
    """Leave-one-out estimates from one build beside the true error on a block of 60 rows (the true error takes a build per row), and the descent over them."""
    x, y = block(frames.doc_quality(spark, sf), 60)
    points = [("grid", 0.1, 2.0), ("grid", 1.0, 2.0), ("grid", 10.0, 2.0)]
    c, s, trace = tune.loo_descend(x, y, 0.1, 2.0, steps=4)
    points.append((f"descent_{len(trace)}", c, s))
    out = []
    for how, c, s in points:
        b = tune.loo_bounds(x, y, c, s)
        out.append((how, c, s, b["sv_share"], b["radius_margin"], b["slack_share"], tune.loo_exact(x, y, c, s)))
    return spark.createDataFrame(out, "method string, c double, sigma double, sv_share double, radius_margin double, slack_share double, loo_error double")


@query(None)
def loo_sv_share(spark, sf):
    """The share of support vectors of a plain build on all labelled documents, an upper estimate of its leave-one-out error, beside its error on other documents."""
    train, test = split(frames.doc_quality(spark, sf), "text_key")
    m = models.fit_binary(train, models.Options(kernel="gaussian", active=False, most_rows=3_000))
    facts = m.facts["1"]
    return spark.createDataFrame([(facts["rows"], facts["sv"], facts["sv"] / facts["rows"], 1 - measure.accuracy(m.predict(test)).first()[0] / 100)], "rows_used int, sv int, sv_share double, test_error double")


@query(None)
def generalisation_gap(spark, sf):
    """Percent correct on training and on other rows, and the bytes a model holds, by kernel and frame."""
    out = []
    for name, df, key in (("doc_quality", frames.doc_quality(spark, sf), "text_key"), ("line_ring", frames.line_ring(spark, sf), "row_id")):
        train, test = split(df, key)
        for kernel in ("linear", "gaussian"):
            m = models.fit_binary(train, models.Options(kernel=kernel, pool=2_000, most_rows=5_000, linear_passes=50))
            a, b = (measure.accuracy(m.predict(t)).first()[0] for t in (train, test))
            held = m.weights.nbytes if m.weights is not None else m.vectors.nbytes + m.coefficients.nbytes
            out.append((name, kernel, a, b, a - b, int(held)))
    return spark.createDataFrame(out, "dataset string, kernel string, train_percent double, test_percent double, gap double, model_bytes bigint")


@query(None)
def one_class_known_rest(spark, sf):
    """A one-class model of documents known to be good, over all the rest: how many it holds for unlike them, and how many of those marked bad."""
    df = frames.doc_one_class(spark, sf)
    m = models.fit_one_class(df.where("y = 1"), models.Options(outlier_rate=0.1))
    bad = read(spark, sf, "labels").where("quality = 0").select(F.col("doc_id").cast("string").alias("row_id"), F.lit(True).alias("bad")).distinct()
    rest = m.score(df.where("y is null")).join(bad, "row_id", "left").withColumn("bad", F.coalesce("bad", F.lit(False)))
    return rest.groupBy("bad").agg(F.count(F.lit(1)).alias("n"), F.avg((F.col("margin") < 0).cast("double")).alias("outlier_share"))


@query(None)
def linear_state(spark, sf):
    """A linear build over all lines whose multipliers are a table: objectives per round until their gap closes."""
    from margin_engine.operators import distributed

    df = frames.line_rare(spark, sf).withColumn("y", F.when(F.get("x", F.lit(0)) + F.get("x", F.lit(1)) > 0.5, 1).otherwise(-1))
    _, trace = distributed.fit_linear_state(df, 0.01, work_folder(spark, "state"), rows_per_part=20_000, rounds=12, tol=0.01)
    return spark.createDataFrame([(t["round"], t["primal"], t["dual"], t["gap"], t["sv"]) for t in trace], "round int, primal double, dual double, gap double, sv bigint")


@query(None)
def w08_search_methods(spark, sf):
    """Grid, coarse to fine, refinement, line and pattern search on the same training block."""
    train, _ = split(frames.doc_quality(spark, sf), "text_key")
    o = models.prep.fit_scale_array(train, "x", 7)
    t = tune.folds(sample.random_sample(train.select("row_id", "x", "y"), 250, "w8", ["row_id"]).withColumn("x", models.prep.scale_array("x", o)), 3).persist()
    cs, ss = [0.1, 1.0, 10.0], [1.0, 3.0]
    guess = es.scalar(es.sigma_classification(t))
    factor = es.scalar(es.complexity(t, "gaussian", guess))
    small = sample.random_sample(t, 120, "coarse", ["row_id"])
    found = {
        "pattern_from_estimates": tune.pattern_search(t, factor, guess, most=3), "coarse_on_sample": tune.coarse_to_fine(t, cs, ss, coarse=small),
        "grid": tune.grid_search(t, cs, ss), "holdout": tune.grid_search(t, cs, ss, hold_out=0), "coarse_to_fine": tune.coarse_to_fine(t, cs, ss),
        "refine": tune.refine(t, (0.1, 10.0), (0.5, 4.0), rounds=2), "line": tune.line_search(t, 0.5, [0.5, 1.0, 2.0, 4.0]), "pattern": tune.pattern_search(t, 1.0, 2.0, most=3),
    }
    return spark.createDataFrame([(k, v["c"], v["sigma"], v["score"], v["all_builds"]) for k, v in found.items()], "method string, c double, sigma double, score double, builds int")


@query(None)
def w19_platform_linear(spark, sf):
    """The platform's own linear machine as an independent check of ours (area under the curve)."""
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.functions import array_to_vector, vector_to_array

    train, test = split(frames.doc_quality(spark, sf), "text_key")
    ours = models.fit_binary(train, models.Options(kernel="linear", complexity=1.0))
    prepared = lambda df: df.withColumn("x", models.prep.scale_array("x", ours.scale)).select("row_id", "y", array_to_vector("x").alias("features"), ((F.col("y") + 1) / 2).alias("label"))
    theirs = LinearSVC(maxIter=50, regParam=0.01).fit(prepared(train)).transform(prepared(test)).withColumn("margin", vector_to_array("rawPrediction")[1])
    out = [("ours", measure.auc_exact(ours.score(test)).first()[0]), ("platform", measure.auc_exact(theirs.select("y", "margin")).first()[0])]
    return spark.createDataFrame(out, "method string, auc double")


def scoring_seconds(spark: SparkSession, sf: str, copies: int, persist: str | None = None) -> tuple[int, float]:
    """(rows, seconds) of scoring the star's lines with a linear model, discarded or persisted."""
    from margin_engine.plans.methods import scored

    df = scored(spark, sf).crossJoin(F.broadcast(spark.range(copies).withColumnRenamed("id", "copy"))).select("l_orderkey", "l_linenumber", "copy", "margin")
    rows = read(spark, sf, "lineitem").count() * copies
    began = time.perf_counter()
    if persist:
        df.write.mode("overwrite").parquet(persist)
    else:
        discard(df)
    return rows, time.perf_counter() - began
