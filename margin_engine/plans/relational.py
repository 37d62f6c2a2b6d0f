"""The relational surface around models: scans, filters, joins, aggregates, windows, sets, functions, streaming windows."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from margin_engine.operators import measure, score
from margin_engine.plans.methods import _M, _W, judged, scored
from margin_engine.plans.registry import query
from margin_engine.sources import frames
from margin_engine.sources.tables import read, slice_view
from margin_engine.streaming import scoring as st

R = lambda c, n=6: F.round(c, n)
_S = f"SELECT CASE WHEN l_discount >= 0.05 AND l_quantity > 20 THEN 1 ELSE -1 END AS y, CASE WHEN {_M} >= 0 THEN 1 ELSE -1 END AS predicted, round({_M}, 3) + 0.0 AS margin, * FROM lineitem"


@query("SELECT event_type, COUNT(*) AS n, round(SUM(value), 4) AS total FROM events GROUP BY 1")
def scan_view(spark, sf):
    read(spark, sf, "events").createOrReplaceTempView("v_events")
    return spark.sql("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM v_events GROUP BY event_type")


@query("SELECT event_id, round(value, 6) AS value FROM events WHERE value > 120")
def slice_of_view(spark, sf):
    return slice_view(spark, read(spark, sf, "events"), "v_slice", "value > 120").select("event_id", R(F.col("value")).alias("value"))


@query("SELECT o_orderkey, CASE WHEN o_totalprice > 250000 THEN 1 ELSE -1 END AS y FROM orders")
def project_targets(spark, sf):
    return read(spark, sf, "orders").select("o_orderkey", F.when(F.col("o_totalprice") > 250000, 1).otherwise(-1).alias("y"))


@query("SELECT event_id, round(coalesce(v, 50.0), 6) AS filled, v IS NULL AS missing FROM (SELECT event_id, CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END AS v FROM events)")
def null_policy(spark, sf):
    v = F.when(F.col("event_id") % 7 == 0, None).otherwise(F.col("value"))
    return read(spark, sf, "events").select("event_id", R(F.coalesce(v, F.lit(50.0))).alias("filled"), v.isNull().alias("missing"))


@query(f"SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey FROM ({_S}) WHERE y * margin <= -6")
def filter_noise(spark, sf):
    df = scored(spark, sf).withColumn("y", F.when((F.col("l_discount") >= 0.05) & (F.col("l_quantity") > 20), 1).otherwise(-1))
    return df.where(F.col("y") * R(F.col("margin"), 3) <= -6).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


@query("SELECT o_orderpriority, COUNT(*) AS lines, round(SUM(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_orders_lines(spark, sf):
    j = read(spark, sf, "lineitem").hint("merge").join(read(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("lines"), R(F.sum("l_quantity"), 2).alias("quantity"))


@query("SELECT CAST(b.i AS INT) AS bin, COUNT(*) AS n FROM events e JOIN range(0, 10) b(i) ON e.value >= b.i * 50 AND e.value < (b.i + 1) * 50 GROUP BY 1")
def join_bins(spark, sf):
    """A range join turned into an equi-join on the interval's number."""
    e = read(spark, sf, "events").select(F.floor(F.col("value") / 50).cast("int").alias("bin"))
    bounds = spark.range(10).select(F.col("id").cast("int").alias("bin"))
    return e.join(F.broadcast(bounds), "bin").groupBy("bin").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def semi_labelled(spark, sf):
    return read(spark, sf, "documents").join(read(spark, sf, "labels"), "doc_id", "left_semi").select("doc_id")


@query("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def anti_holdout(spark, sf):
    return read(spark, sf, "documents").join(read(spark, sf, "labels"), "doc_id", "left_anti").select("doc_id")


@query("SELECT event_id, coalesce(w, 0.0)::DOUBLE AS weight FROM events LEFT JOIN (VALUES ('click', 1.5), ('view', 0.5)) t(k, w) ON event_type = k")
def outer_unknown(spark, sf):
    """An unknown category contributes nothing."""
    known = spark.createDataFrame([("click", 1.5), ("view", 0.5)], "k string, w double")
    return read(spark, sf, "events").join(F.broadcast(known), F.col("event_type") == F.col("k"), "left").select("event_id", F.coalesce("w", F.lit(0.0)).alias("weight"))


@query("SELECT coalesce(a.p_type, b.p_type) AS p_type, coalesce(a.n, 0) AS small, coalesce(b.n, 0) AS large FROM (SELECT p_type, COUNT(*) AS n FROM part WHERE p_size < 3 GROUP BY 1) a FULL JOIN (SELECT p_type, COUNT(*) AS n FROM part WHERE p_size > 48 GROUP BY 1) b ON a.p_type = b.p_type")
def compare_models(spark, sf):
    p = read(spark, sf, "part")
    a = p.where("p_size < 3").groupBy("p_type").agg(F.count(F.lit(1)).alias("small"))
    b = p.where("p_size > 48").groupBy("p_type").agg(F.count(F.lit(1)).alias("large"))
    return a.join(b, "p_type", "full").select("p_type", F.coalesce("small", F.lit(0)).alias("small"), F.coalesce("large", F.lit(0)).alias("large"))


@query("SELECT event_id, max(v) AS version FROM events JOIN (SELECT i AS v, TIMESTAMP '2024-01-01' + to_days((i * 5)::INT) AS since FROM range(0, 6) t(i)) m ON ts >= since GROUP BY 1")
def asof_model_version(spark, sf):
    """The latest model version valid at an event's time: versions and events in one ordered stream per day bucket."""
    versions = spark.range(6).select(F.col("id").alias("v"), (F.to_timestamp(F.lit("2024-01-01")) + F.make_interval(days=(F.col("id") * 5).cast("int"))).alias("since"))
    held = versions.agg(F.array_sort(F.collect_list(F.struct("since", "v"))).alias("all"))
    e = read(spark, sf, "events").crossJoin(F.broadcast(held))
    valid = F.filter("all", lambda x: x["since"] <= F.col("ts"))
    return e.select("event_id", F.element_at(valid, -1)["v"].alias("version"))


@query("SELECT quality, COUNT(*) AS n FROM labels GROUP BY 1")
def class_counts(spark, sf):
    return read(spark, sf, "labels").groupBy("quality").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS sd, round(covar_samp(value, event_id), 2) AS covariance, round(corr(value, event_id), 6) AS correlation FROM events")
def target_stats(spark, sf):
    return read(spark, sf, "events").agg(R(F.avg("value")).alias("mean"), R(F.stddev_samp("value")).alias("sd"), R(F.covar_samp("value", "event_id"), 2).alias("covariance"), R(F.corr("value", "event_id")).alias("correlation"))


_STAR = "FROM (SELECT r_name, n_name, margin FROM (" + _S + ") JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _by_place(spark, sf):
    n = read(spark, sf, "nation").join(read(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    s = read(spark, sf, "supplier").join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name", "r_name")
    return scored(spark, sf).join(F.broadcast(s), F.col("l_suppkey") == F.col("s_suppkey")).withColumn("out", (R(F.col("margin"), 3) < 0).cast("double"))


@query(f"SELECT r_name, n_name, COUNT(*) AS n, round(avg((margin < 0)::INT::DOUBLE), 6) AS rate {_STAR} GROUP BY ROLLUP (r_name, n_name)")
def accuracy_rollup(spark, sf):
    return _by_place(spark, sf).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"), R(F.avg("out")).alias("rate"))


@query(f"SELECT r_name, l_returnflag, COUNT(*) AS n, round(avg((margin < 0)::INT::DOUBLE), 6) AS rate FROM ({_S}) JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, l_returnflag)")
def outlier_cube(spark, sf):
    return _by_place(spark, sf).cube("r_name", "l_returnflag").agg(F.count(F.lit(1)).alias("n"), R(F.avg("out")).alias("rate"))


@query(f"SELECT l_returnflag, l_linestatus, COUNT(*) AS n, round(avg(margin), 5) AS mean FROM ({_S}) GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def score_grouping_sets(spark, sf):
    m = judged(spark, sf)
    return m.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), R(F.avg("margin"), 5).alias("mean"))


@query("SELECT p_partkey, unnest(['p_size', 'p_retailprice']) AS feature, unnest([p_size::DOUBLE, round(p_retailprice, 4)]) AS value FROM part")
def features_unpivot(spark, sf):
    p = read(spark, sf, "part").select("p_partkey", F.col("p_size").cast("double").alias("p_size"), R(F.col("p_retailprice"), 4).alias("p_retailprice"))
    return p.unpivot("p_partkey", ["p_size", "p_retailprice"], "feature", "value")


@query("SELECT event_id, rank() OVER w AS rank, dense_rank() OVER w AS dense, row_number() OVER (PARTITION BY event_type ORDER BY round(value), event_id) AS row, ntile(10) OVER (PARTITION BY event_type ORDER BY round(value), event_id)::INT AS decile, round(percent_rank() OVER w, 6) AS share FROM events WINDOW w AS (PARTITION BY event_type ORDER BY round(value))")
def rank_scores(spark, sf):
    w = Window.partitionBy("event_type").orderBy(F.round("value"))
    u = Window.partitionBy("event_type").orderBy(F.round("value"), "event_id")
    return read(spark, sf, "events").select("event_id", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.row_number().over(u).alias("row"), F.ntile(10).over(u).alias("decile"), R(F.percent_rank().over(w)).alias("share"))


@query(f"SELECT CAST(least(floor((margin + 8) / 1.6), 9) AS INT) AS decile, COUNT(*) AS n, SUM((y = 1)::INT)::BIGINT AS hits FROM ({_S}) GROUP BY 1")
def score_deciles(spark, sf):
    """A lift table over ten margin intervals: no sort of all rows."""
    at = F.least(F.floor((F.col("margin") + 8) / 1.6), F.lit(9)).cast("int")
    return judged(spark, sf).groupBy(at.alias("decile")).agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("y") == 1).cast("bigint")).alias("hits"))


@query("SELECT event_id, round(value - lag(value) OVER w, 6) AS change, round(first_value(value) OVER w, 6) AS first, round(lead(value) OVER w, 6) AS next FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def margin_drift(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return read(spark, sf, "events").select("event_id", R(F.col("value") - F.lag("value").over(w)).alias("change"), R(F.first("value").over(w)).alias("first"), R(F.lead("value").over(w)).alias("next"))


@query("SELECT day, round(SUM(bad) OVER w / SUM(n) OVER w, 6) AS rate FROM (SELECT CAST(ts AS DATE)::VARCHAR AS day, SUM((value > 100)::INT)::DOUBLE AS bad, COUNT(*) AS n FROM events GROUP BY 1) WINDOW w AS (ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW)")
def rolling_outlier_rate(spark, sf):
    d = read(spark, sf, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.sum((F.col("value") > 100).cast("double")).alias("bad"), F.count(F.lit(1)).alias("n"))
    w = Window.orderBy("day").rowsBetween(-6, 0)
    return d.select("day", R(F.sum("bad").over(w) / F.sum("n").over(w)).alias("rate"))


@query("SELECT event_type, event_id FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) AS r FROM events) WHERE r <= 5")
def topk_per_class(spark, sf):
    w = Window.partitionBy("event_type").orderBy(F.col("value").desc(), "event_id")
    return read(spark, sf, "events").withColumn("r", F.row_number().over(w)).where("r <= 5").select("event_type", "event_id")


@query("SELECT event_id, 'high' AS side FROM events WHERE value > 150 UNION ALL SELECT event_id, 'low' FROM events WHERE value < 0.5")
def pool_union(spark, sf):
    e = read(spark, sf, "events")
    return e.where("value > 150").select("event_id", F.lit("high").alias("side")).unionByName(e.where("value < 0.5").select("event_id", F.lit("low").alias("side")))


@query("SELECT event_id FROM events WHERE value > 50 INTERSECT SELECT event_id FROM events WHERE event_id % 3 = 0")
def sample_overlap(spark, sf):
    e = read(spark, sf, "events")
    return e.where("value > 50").select("event_id").intersect(e.where("event_id % 3 = 0").select("event_id"))


@query("SELECT user_id % 10 AS k FROM events EXCEPT ALL SELECT user_id % 10 FROM events WHERE value > 20")
def shrunk_except(spark, sf):
    e = read(spark, sf, "events").withColumn("k", F.col("user_id") % 10)
    return e.select("k").exceptAll(e.where("value > 20").select("k"))


# ---- windows over event time (the batch forms of the streams)


@query("SELECT event_type, CAST(date_trunc('day', ts) AS VARCHAR)[1:10] AS day, COUNT(*) AS n, SUM((value > 100)::INT)::BIGINT AS outliers FROM events GROUP BY 1, 2")
def tumbling_outlier_rate(spark, sf):
    t = st.windowed_rate(read(spark, sf, "events").withColumn("margin", 100 - F.col("value")), "1 day")
    return t.select("event_type", F.date_format("start", "yyyy-MM-dd").alias("day"), "n", "outliers")


@query("SELECT day, SUM(n)::BIGINT AS n FROM (SELECT CAST(CAST(ts AS DATE) - i::INT AS VARCHAR) AS day, 1 AS n FROM events, range(0, 2) t(i)) GROUP BY 1")
def sliding_outlier_rate(spark, sf):
    t = st.windowed_rate(read(spark, sf, "events").withColumn("margin", 100 - F.col("value")), "2 days", "1 day")
    return t.groupBy(F.date_format("start", "yyyy-MM-dd").alias("day")).agg(F.sum("n").alias("n"))


@query("SELECT user_id, COUNT(*) AS sessions, SUM(c)::BIGINT AS events FROM (SELECT user_id, s, COUNT(*) AS c FROM (SELECT user_id, SUM(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY 1, 2) GROUP BY 1")
def session_activity(spark, sf):
    s = read(spark, sf, "events").groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("c"))
    return s.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("c").alias("events"))


# ---- function families


@query("SELECT event_id, round(exp(-value / 50), 6) AS e, round(tanh(value / 100), 6) AS t, round(ln(1 + value), 6) AS l, round(sin(radians(value)), 6) AS s, CAST(ceil(value) AS BIGINT) AS c FROM events")
def fn_math(spark, sf):
    v = F.col("value")
    return read(spark, sf, "events").select("event_id", R(F.exp(-v / 50)).alias("e"), R(F.tanh(v / 100)).alias("t"), R(F.log1p(v)).alias("l"), R(F.sin(F.radians(v))).alias("s"), F.ceil(v).cast("bigint").alias("c"))


@query("SELECT p_partkey, lower(p_brand) AS brand, length(p_name)::INT AS len, substr(md5(p_name), 1, 8) AS mark, regexp_replace(p_type, '[AEIOU]', '_', 'g') AS masked FROM part")
def fn_string(spark, sf):
    return read(spark, sf, "part").select("p_partkey", F.lower("p_brand").alias("brand"), F.length("p_name").alias("len"), F.substring(F.md5("p_name"), 1, 8).alias("mark"), F.regexp_replace("p_type", "[AEIOU]", "_").alias("masked"))


@query("SELECT event_id, hour(ts)::INT AS h, (dayofweek(ts) + 1)::INT AS d, date_diff('day', DATE '2024-01-01', ts::DATE)::INT AS days, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour_start FROM events")
def fn_date(spark, sf):
    return read(spark, sf, "events").select("event_id", F.hour("ts").alias("h"), F.dayofweek("ts").alias("d"), F.date_diff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("days"), F.unix_timestamp(F.date_trunc("hour", "ts")).alias("hour_start"))


@query("SELECT vec_id, round(list_max(e), 6) AS top, len(list_filter(e, lambda x: x > 0))::INT AS positive, round(list_sum(e[1:8]), 6) AS head FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings)")
def fn_array(spark, sf):
    e = F.col("embedding").cast("array<double>")
    return read(spark, sf, "embeddings").select("vec_id", R(F.array_max(e)).alias("top"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), R(F.aggregate(F.slice(e, 1, 8), F.lit(0.0), lambda a, x: a + x)).alias("head"))


@query("SELECT l_orderkey, COUNT(*)::INT AS brands, SUM(CASE WHEN p_brand = 'Brand#11' THEN q END)::DOUBLE AS one FROM (SELECT l_orderkey, p_brand, SUM(l_quantity) AS q FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2) GROUP BY 1")
def fn_map(spark, sf):
    return frames.baskets(spark, sf).select("l_orderkey", F.size("basket").alias("brands"), F.try_element_at("basket", F.lit("Brand#11")).cast("double").alias("one"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS INT) AS k FROM events")
def fn_json(spark, sf):
    return read(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


# ---- two models in one query

_M2 = "(1.0 - 0.1 * l_quantity + 20.0 * l_tax)"


@query(f"SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, round({_M2}, 6) + 0.0 AS second FROM lineitem WHERE 1 / (1 + exp(-1.5 * {_M} + 0.1)) > 0.5")
def pipeline_score(spark, sf):
    """The second model is applied only to rows that pass the first one's probability."""
    kept = scored(spark, sf).where(score.probability(F.col("margin"), -1.5, 0.1) > 0.5)
    return kept.select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", R(score.linear_expression({"l_quantity": -0.1, "l_tax": 20.0}, 1.0)).alias("second"))


@query(f"SELECT (CASE WHEN {_M} >= 0 THEN 1 ELSE -1 END)::INT AS first, (CASE WHEN {_M2} >= 0 THEN 1 ELSE -1 END)::INT AS second, COUNT(*) AS n FROM lineitem GROUP BY 1, 2")
def parallel_score(spark, sf):
    sign = lambda m: F.when(m >= 0, 1).otherwise(-1)
    both = scored(spark, sf).select(sign(F.col("margin")).alias("first"), sign(score.linear_expression({"l_quantity": -0.1, "l_tax": 20.0}, 1.0)).alias("second"))
    return both.groupBy("first", "second").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT l_returnflag, COUNT(*) AS n FROM lineitem WHERE {_M} > (SELECT avg({_M}) FROM lineitem) GROUP BY 1")
def score_subquery(spark, sf):
    score.register_linear(spark, "sub", _W, -4.0)
    read(spark, sf, "lineitem").createOrReplaceTempView("sub_lines")
    args = "l_quantity, l_discount, l_extendedprice"
    return spark.sql(f"SELECT l_returnflag, count(*) AS n FROM sub_lines WHERE margin_sub({args}) > (SELECT avg(margin_sub({args})) FROM sub_lines) GROUP BY l_returnflag")


@query(f"SELECT round(100 * avg((predicted = y)::INT::DOUBLE), 6) AS percent_correct, l_returnflag FROM ({_S}) GROUP BY 2")
def accuracy_by_class(spark, sf):
    parts = judged(spark, sf).groupBy("l_returnflag").agg(R(100 * F.avg((F.col("y") == F.col("predicted")).cast("double"))).alias("percent_correct"))
    return parts.select("percent_correct", "l_returnflag")


@query(f"SELECT COUNT(*) AS violators FROM ({_S}) WHERE y * margin < 1")
def margin_violators(spark, sf):
    v = judged(spark, sf).select(measure.violation(F.col("y"), F.col("margin"), F.lit("lower")).alias("violation"))
    return v.agg(F.count_if(F.col("violation") > 0).alias("violators"))
