"""Operators on DataFrames: edge cases, samples, scoring plans, streaming, registered queries."""

from __future__ import annotations

import duckdb
import pytest
from pyspark.sql import functions as F

from margin_engine.functions import kernels
from margin_engine.operators import estimate as es
from margin_engine.operators import measure, models, prep, sample, score
from margin_engine.plans import methods, preparation, registry, relational  # noqa: F401
from margin_engine.sources import frames
from margin_engine.sources.tables import read, write_scores
from margin_engine.streaming import scoring as stream

#: Trained queries take longer; the driver runs every one of them.
SLOW = {"pool_ova", "pool_binary", "strat_sample_class", "strat_sample_one_pass", "strat_quota"}
FAST = sorted(set(registry.ORACLES) - SLOW)


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return c


@pytest.mark.parametrize("name", FAST)
def test_query_equals_sql(spark, sf, duck, name):
    df = registry.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    cur = duck.execute(registry.ORACLES[name])
    names = [d[0] for d in cur.description]
    want = sorted(str(tuple(r[names.index(c)] for c in cols)) for r in cur.fetchall())
    assert sorted(names) == cols
    assert sorted(str(tuple(r[c] for c in cols)) for r in df.collect()) == want


def test_every_query_has_a_name_of_its_own():
    assert len(registry.QUERIES) >= 130 and set(registry.ORACLES) <= set(registry.QUERIES)


def test_one_pass_equals_two_pass_whatever_the_partitioning(spark, sf):
    e = read(spark, sf, "events").select("event_id", "event_type")
    rows = lambda df: sorted(r[0] for r in df.select("event_id").collect())
    a = rows(sample.stratified(e, "event_type", ["event_id"], 90, 50))
    assert a == rows(sample.stratified_one_pass(e.repartition(7), "event_type", ["event_id"], 90, 50)) == rows(sample.stratified(e.repartition(3), "event_type", ["event_id"], 90, 50))
    assert len(a) == 90


def test_unit_and_scale_edges(spark):
    df = spark.createDataFrame([(1, [0.0, 0.0], 5.0), (2, [3.0, 4.0], 5.0), (3, [3.0, 4.0], None)], "i int, v array<double>, c double")
    u = {r[0]: r[1] for r in df.select("i", kernels.unit(F.col("v"))).collect()}
    assert u[1] == [0.0, 0.0] and u[2] == [0.6, 0.8]
    s = prep.fit_scale(df, ["c"])
    assert s["c"] == (5.0, 1.0) and [r[0] for r in prep.apply_scale(df, s).select("c").collect()] == [0.0, 0.0, 0.0]


def test_unseen_and_missing_categories(spark):
    df = spark.createDataFrame([(1, "a"), (2, "b"), (3, None)], "i int, k string")
    d = prep.dictionary(df, ["k"], ["n"])
    assert [(r.feature_id, r.category) for r in d.orderBy("feature_id").collect()] == [(0, None), (1, "a"), (2, "b")]
    new = spark.createDataFrame([(1, "b"), (2, "z"), (3, None)], "i int, k string")
    assert [r.idx for r in prep.encode_sparse(new, d, ["k"], ["i"]).orderBy("i").collect()] == [[2], [], []]


def test_complexity_with_only_noise_and_few_rows(spark):
    df = spark.createDataFrame([("a", [1.0], 1), ("b", [1.0], -1)], "row_id string, x array<double>, y int")
    assert es.complexity(df, "linear").first()[0] == 1.0
    assert es.complexity(df.where("false"), "linear").first()[0] == 1.0


def test_percentile_ties_and_empty(spark):
    df = spark.createDataFrame([(i, 1.0 if i < 5 else 2.0) for i in range(10)], "i int, v double")
    assert es.percentile(df, "v", "i").first()[0] == 1.0 and es.percentile(df.where("false"), "v", "i").first() is None


def test_linear_scoring_is_one_stage_and_inlined(spark, sf):
    plan = registry.QUERIES["sql_functions"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Exchange" not in plan


def test_threshold_reaches_the_scan(spark, sf):
    plan = registry.QUERIES["filter_margin"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(l_quantity" in plan or "GreaterThan(l_quantity" in plan


def test_bounds_lose_no_row(spark, sf):
    lines, ranges = read(spark, sf, "lineitem"), {"l_quantity": (1.0, 50.0), "l_discount": (0.0, 0.1)}
    w = {"l_quantity": 0.3, "l_discount": -20.0}
    assert score.margin_filter(lines, w, -5.0, ranges, 6.0).count() == lines.where(score.linear_expression(w, -5.0) > 6).count() > 0


def test_too_many_terms_are_refused(spark):
    with pytest.raises(ValueError):
        score.register_linear(spark, "wide", {f"c{i}": 1.0 for i in range(40)}, 0.0)


def test_build_save_load_score(spark, sf, tmp_path):
    train = frames.doc_quality(spark, sf)
    for kernel in ("gaussian", "linear"):
        m = models.fit_binary(train, models.Options(kernel=kernel))
        m.save(str(tmp_path / kernel), spark)
        again = models.load(str(tmp_path / kernel), spark)
        a, b = (sorted(tuple(r) for r in x.score(train).select("row_id", F.round("margin", 9)).collect()) for x in (m, again))
        assert a == b and measure.accuracy(m.predict(train)).first()[0] > 85


def test_one_class_and_regression_build(spark, sf):
    df = frames.event_outlier(spark, sf)
    m = models.fit_one_class(df, models.Options(outlier_rate=0.1))
    assert abs(measure.outlier_rate(m.score(df)).first()[0] - 0.1) < 0.05
    lin = models.fit_one_class(frames.embedding_label(spark, sf), models.Options(kernel="linear", eta=0.2, scale=False))
    assert lin.score(frames.embedding_label(spark, sf)).count() == 500
    r = models.fit_regression(frames.part_price(spark, sf), models.Options(kernel="gaussian", most_rows=150))
    assert measure.rmse(r.predict(frames.part_price(spark, sf))).first()[0] < 6


def test_multiclass_strategies(spark, sf):
    df = spark.createDataFrame([(str(i), [float(i % 3), float((i * 7) % 5) / 10], "abc"[i % 3]) for i in range(90)], "row_id string, x array<double>, y string")
    for how, n in (("ova", 3), ("ovo", 3)):
        for kernel in ("gaussian", "linear"):
            m = models.fit_multiclass(df, models.Options(kernel=kernel, complexity=10.0), how)
            assert len(m.bias) == n and measure.accuracy(models.predict_multiclass(m, df)).first()[0] > (95 if kernel == "gaussian" or how == "ovo" else 60)


def test_calibration(spark, sf):
    df = frames.doc_quality(spark, sf)
    m = models.calibrate(models.fit_binary(df), df)
    p = m.score(df).select("y", score.probability(F.col("margin"), *m.calibration).alias("p")).groupBy("y").avg("p").collect()
    means = {r[0]: r[1] for r in p}
    assert means[1] > 0.6 > means[-1]


def test_stream_scores_and_windows_equal_batch(spark, sf, tmp_path):
    e = read(spark, sf, "events").withColumn("margin", 60 - F.col("value"))
    e.orderBy("event_id").coalesce(1).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema(e.schema).parquet(str(tmp_path / "in"))
    q = stream.windowed_rate(source, "1 day").writeStream.format("memory").queryName("w").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = lambda df: sorted(tuple(r) for r in df.collect())
    assert rows(spark.table("w")) == rows(stream.windowed_rate(e, "1 day"))


def test_stream_state_and_reservoir(spark, sf, tmp_path):
    e = read(spark, sf, "events").withColumn("margin", 60 - F.col("value"))
    e.repartition(3).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for name, df in (("means", stream.running_means(source)), ("res", stream.reservoir(source, "event_type", ["event_id"], 5))):
        df.writeStream.format("memory").queryName(name).outputMode("update").trigger(availableNow=True).start().awaitTermination()
    top = {r[0]: r[1] for r in spark.table("means").groupBy("user_id").agg(F.max("n")).collect()}
    assert top == {r[0]: r[1] for r in e.groupBy("user_id").count().collect()}
    want = {r.event_type: 0 for r in e.select("event_type").distinct().collect()}
    batch = {(r.event_type, r.event_id) for r in sample.bottom(e, ["event_type"], 5, "strat", ["event_id"]).collect()}
    seen = {(r.y, int(r.k.split("|")[1])) for r in spark.table("res").collect()}
    assert batch <= seen and set(want) == {y for y, _ in seen}


def test_stream_dedup_and_hot_swap(spark, sf, tmp_path):
    e = read(spark, sf, "events").limit(200)
    e.unionByName(e).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema(e.schema).parquet(str(tmp_path / "in"))
    got = []
    w = stream.score_with_latest(stream.without_repeats(source, ["event_id"]), lambda: lambda b: b.withColumn("margin", 60 - F.col("value")), lambda b, n: got.append(b.count()))
    w.trigger(availableNow=True).start().awaitTermination()
    assert sum(got) == 200


def test_scores_are_written_clustered(spark, sf, tmp_path):
    df = read(spark, sf, "events").withColumn("margin", 60 - F.col("value"))
    write_scores(df, str(tmp_path / "s"), "margin", ["event_type"])
    assert spark.read.parquet(str(tmp_path / "s")).where("margin < 0").count() == df.where("margin < 0").count()


def test_pipeline_stages(spark, sf):
    from pyspark.ml import Pipeline

    from margin_engine.operators import distributed

    df = frames.doc_quality(spark, sf)
    fitted = Pipeline(stages=[distributed.MarginClassifier()]).fit(df)
    assert measure.accuracy(fitted.transform(df)).first()[0] > 85
    one = distributed.OneClassMargin(models.Options(outlier_rate=0.1)).fit(frames.event_outlier(spark, sf))
    assert "margin" in one.transform(frames.event_outlier(spark, sf)).columns
