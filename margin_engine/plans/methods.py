"""Queries on estimates, models, scoring and measures."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from margin_engine.functions.hashing import bucket
from margin_engine.operators import dual as dl
from margin_engine.operators import estimate as es
from margin_engine.operators import measure, models, prep, score
from margin_engine.plans.registry import query
from margin_engine.sources import frames
from margin_engine.sources.tables import read

R = lambda c, n=6: F.round(c, n)

# ---- parameter estimates on embeddings: the positive side is label 0 to 4

_E = "SELECT vec_id AS id, embedding::DOUBLE[] AS x, CASE WHEN label < 5 THEN 1 ELSE -1 END AS y FROM embeddings"
_DOT = "list_sum(list_transform(list_zip(a.x, b.x), lambda z: z[1] * z[2]))"
_SQ = "list_sum(list_transform(list_zip(a.x, b.x), lambda z: (z[1] - z[2]) * (z[1] - z[2])))"


def _bottom(salt: str, k: int, frame: str = _E) -> str:
    return f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY y ORDER BY md5('{salt}|' || id), CAST(id AS VARCHAR)) AS r FROM ({frame})) WHERE r <= {k}"


def emb(spark, sf):
    return frames.embedding_label(spark, sf).select("row_id", "x", F.when(F.col("y") < 5, 1).otherwise(-1).alias("y"))


def _c_detail(kernel: str) -> str:
    k = _DOT if kernel == "linear" else f"exp(-{_SQ} / (2 * 1.2 * 1.2))"
    return f"WITH s AS ({_bottom('cest', 30)}) SELECT a.id, a.y, SUM(b.y * {k}) AS g FROM s a CROSS JOIN s b GROUP BY 1, 2"


def _c_sql(kernel: str, order: str = "DESC") -> str:
    return f"SELECT round(c, 6) AS estimate FROM (SELECT c, row_number() OVER (ORDER BY c {order}, CAST(id AS VARCHAR)) AS p, COUNT(*) OVER () AS n FROM (SELECT id, 1 / abs(g) AS c FROM ({_c_detail(kernel)}) WHERE y * g > 0)) WHERE p = ceil(0.9 * n)"


for _k in ("linear", "gaussian"):
    query(_c_sql(_k), f"c_est_{_k}")(lambda spark, sf, k=_k: es.complexity(emb(spark, sf), k, 1.2).select(R(F.col("estimate")).alias("estimate")))
query(_c_sql("gaussian", "ASC"), "c_est_asc")(lambda spark, sf: es.complexity(emb(spark, sf), "gaussian", 1.2, order="asc").select(R(F.col("estimate")).alias("estimate")))


@query(f"SELECT id AS vec_id, y, round(g, 6) AS g, y * g <= 0 AS noisy FROM ({_c_detail('gaussian')})")
def c_est_detail(spark, sf):
    return es.complexity_detail(emb(spark, sf), "gaussian", 1.2).select(F.col("row_id").cast("bigint").alias("vec_id"), "y", R(F.col("g")).alias("g"), "noisy")


@query(f"SELECT COUNT(*) AS noisy FROM ({_c_detail('gaussian')}) WHERE y * g <= 0")
def c_est_noise_count(spark, sf):
    return es.complexity_detail(emb(spark, sf), "gaussian", 1.2).where("noisy").agg(F.count(F.lit(1)).alias("noisy"))


_OVA = "SELECT vec_id AS id, embedding::DOUBLE[] AS x, CASE WHEN label = {k} THEN 1 ELSE -1 END AS y FROM embeddings"


@query(" UNION ALL ".join(f"SELECT {k} AS label, estimate FROM ({_c_sql('linear').replace(_E, _OVA.format(k=k))})" for k in range(3)))
def c_est_ova(spark, sf):
    out = None
    for k in range(3):
        df = frames.embedding_label(spark, sf).select("row_id", "x", F.when(F.col("y") == k, 1).otherwise(-1).alias("y"))
        one = es.complexity(df, "linear").select(F.lit(k).alias("label"), R(F.col("estimate")).alias("estimate"))
        out = one if out is None else out.unionByName(one)
    return out


@query(" UNION ALL ".join(f"SELECT {k} AS label, estimate FROM ({_c_sql('linear').replace(_E, _OVA.format(k=k))})" for k in range(10)))
def c_est_ova_all(spark, sf):
    """One factor for every label that the table holds."""
    df = frames.embedding_label(spark, sf)
    out = None
    for k in sorted(r["y"] for r in df.select("y").distinct().collect()):
        one = es.complexity(df.select("row_id", "x", F.when(F.col("y") == k, 1).otherwise(-1).alias("y")), "linear").select(F.lit(k).cast("int").alias("label"), R(F.col("estimate")).alias("estimate"))
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT round(3 * stddev_samp(value), 6) AS estimate FROM events")
def c_est_regression(spark, sf):
    return es.complexity_regression(read(spark, sf, "events"), "value").select(R(F.col("estimate")).alias("estimate"))


_CP = f"WITH s AS ({_bottom('sigma', 150)}) SELECT a.r AS rank, sqrt({_SQ}) AS dist FROM s a JOIN s b ON a.r = b.r AND a.y = 1 AND b.y = -1"
_RP = f"WITH s AS (SELECT *, row_number() OVER (ORDER BY md5('sigma|' || id), CAST(id AS VARCHAR)) AS r FROM ({_E})) SELECT a.r AS rank, sqrt({_SQ}) AS dist FROM s a JOIN s b ON b.r = a.r + 150 WHERE a.r <= 150"
_NEAREST = "SELECT round(dist, 6) AS estimate FROM (SELECT dist, row_number() OVER (ORDER BY dist DESC, rank) AS p, COUNT(*) OVER () AS n FROM ({})) WHERE p = ceil(0.9 * n)"


@query(f"SELECT rank, round(dist, 6) AS dist FROM ({_CP})")
def sigma_pairs(spark, sf):
    return es.class_pairs(emb(spark, sf), 150).select("rank", R(F.col("dist")).alias("dist"))


@query(_NEAREST.format(_CP))
def sigma_class(spark, sf):
    return es.sigma_classification(emb(spark, sf), 150).select(R(F.col("estimate")).alias("estimate"))


@query(_NEAREST.format(_RP))
def sigma_reg(spark, sf):
    return es.sigma_regression(emb(spark, sf), 150).select(R(F.col("estimate")).alias("estimate"))


query(_NEAREST.format(_RP), "sigma_oneclass")(sigma_reg)
query(_NEAREST.format(_CP).replace("DESC", "ASC"), "percentile_asc")(lambda spark, sf: es.sigma_classification(emb(spark, sf), 150, order="asc").select(R(F.col("estimate")).alias("estimate")))
query("SELECT round(value, 6) AS estimate FROM (SELECT value, row_number() OVER (ORDER BY value DESC, event_id) AS p, COUNT(*) OVER () AS n FROM events) WHERE p = ceil(0.9 * n)", "percentile_desc")(lambda spark, sf: es.percentile(read(spark, sf, "events"), "value", "event_id").select(R(F.col("estimate")).alias("estimate")))


@query("SELECT DISTINCT round(sqrt(len(embedding)), 6) AS estimate FROM embeddings")
def sigma_sqrt_d(spark, sf):
    return read(spark, sf, "embeddings").select(R(F.sqrt(F.size("embedding"))).alias("estimate")).distinct()


@query("SELECT CASE WHEN dims >= 100 THEN 'linear' ELSE 'gaussian' END AS kernel, dims FROM (SELECT 2 + COUNT(DISTINCT p_brand) + COUNT(DISTINCT p_type) AS dims FROM part)")
def kernel_choice(spark, sf):
    dims = prep.dimension_count(read(spark, sf, "part"), ["p_brand", "p_type"], 2)
    return dims.select(F.when(F.col("dims") >= 100, "linear").otherwise("gaussian").alias("kernel"), "dims")


@query("SELECT round(0.01 * avg(value), 6) AS epsilon FROM events")
def eps_initial(spark, sf):
    return read(spark, sf, "events").agg(R(0.01 * F.avg("value")).alias("epsilon"))


def _eps_rows(spark, sf):
    """The 300 least hashes; which side a row is on comes from the hash's last digits, since the first ones are all zero where the table is large."""
    df = frames.line_charge(spark, sf).withColumn("h", F.md5(F.concat(F.lit("eps|"), F.col("row_id")))).orderBy("h", "row_id").limit(300)
    return df.select("row_id", "x", (F.col("y") / 1000).alias("y"), (F.conv(F.substring("h", 31, 2), 16, 10).cast("int") % 2 == 0).alias("held"))


def _eps_trace(spark, sf):
    return es.epsilon_trace(_eps_rows(spark, sf), "gaussian", 2.0, 90.0)


@query(None)
def eps_update_trace(spark, sf):
    """The search's widths and residuals; ``due`` is the mean of the width and residual before."""
    over = Window.orderBy("round")
    due = (F.lag("epsilon").over(over) + F.lag("residual").over(over)) / 2
    return _eps_trace(spark, sf).select("round", "epsilon", "residual", due.alias("due"))


@query(None)
def eps_argmin(spark, sf):
    """The width that the search returns, beside every width it tried."""
    rows = _eps_rows(spark, sf).orderBy("row_id").toPandas()
    x, y, held = np.array(rows["x"].tolist()), rows["y"].to_numpy(float), rows["held"].to_numpy(bool)
    picked, trace = es.epsilon_search(x[~held], y[~held], x[held], y[held], "gaussian", 2.0, 90.0)
    return spark.createDataFrame([(r, e, m, picked) for r, e, m in trace], "round int, epsilon double, residual double, picked double")


# ---- scoring with constant models

_W = {"l_quantity": 0.2, "l_discount": 30.0, "l_extendedprice": -0.0000517283461}
_M = "(-4.0 + 0.2 * l_quantity + 30.0 * l_discount - 0.0000517283461 * l_extendedprice)"
_ID = "l_orderkey, l_partkey, l_suppkey, l_linenumber"


def scored(spark, sf):
    return read(spark, sf, "lineitem").withColumn("margin", score.linear_expression(_W, -4.0))


@query(f"SELECT {_ID}, round({_M}, 6) AS margin FROM lineitem")
def margin_linear_dense(spark, sf):
    return scored(spark, sf).select(*_ID.split(", "), R(F.col("margin")).alias("margin"))


@query(f"SELECT {_ID}, round({_M}, 6) AS margin, CASE WHEN {_M} >= 0 THEN 1 ELSE -1 END AS predicted, round(1 / (1 + exp(-1.5 * {_M} + 0.1)), 6) AS probability FROM lineitem WHERE 1 / (1 + exp(-1.5 * {_M} + 0.1)) > 0.5")
def sql_functions(spark, sf):
    """The scoring operator inside SQL: in the select list and in the condition."""
    score.register_linear(spark, "charge", _W, -4.0, (-1.5, 0.1))
    read(spark, sf, "lineitem").createOrReplaceTempView("score_lines")
    args = "l_quantity, l_discount, l_extendedprice"
    return spark.sql(f"SELECT {_ID}, round(margin_charge({args}), 6) AS margin, predict_charge({args}) AS predicted, round(probability_charge({args}), 6) AS probability FROM score_lines WHERE probability_charge({args}) > 0.5")


@query(f"SELECT {_ID} FROM lineitem WHERE {_M} > 3.5")
def filter_margin(spark, sf):
    """With the single-column bounds that the threshold implies, which reach the scan."""
    ranges = {"l_quantity": (1.0, 50.0), "l_discount": (0.0, 0.1), "l_extendedprice": (0.0, 110_000.0)}
    return score.margin_filter(read(spark, sf, "lineitem"), _W, -4.0, ranges, 3.5).select(*_ID.split(", "))


@query(f"SELECT {_ID} FROM lineitem WHERE 1 / (1 + exp(-1.5 * {_M} + 0.1)) > 0.9")
def filter_probability(spark, sf):
    return scored(spark, sf).where(score.probability(F.col("margin"), -1.5, 0.1) > 0.9).select(*_ID.split(", "))


@query(f"SELECT l_returnflag, round(avg(1 / (1 + exp(-1.5 * {_M} + 0.1))), 6) AS p FROM lineitem GROUP BY 1")
def probability_sigmoid(spark, sf):
    return scored(spark, sf).groupBy("l_returnflag").agg(R(F.avg(score.probability(F.col("margin"), -1.5, 0.1))).alias("p"))


@query("SELECT vec_id, round(list_sum(list_transform(list_zip(embedding::DOUBLE[], range(64)), lambda z: z[1] * ((z[2] % 7) - 3))) + 0.25, 6) AS margin FROM embeddings")
def margin_linear_sparse(spark, sf):
    e = read(spark, sf, "embeddings").select("vec_id", F.sequence(F.lit(0), F.lit(63)).alias("idx"), F.col("embedding").cast("array<double>").alias("val"))
    return e.select("vec_id", R(score.sparse_margin(F.col("idx"), F.col("val"), [(j % 7) - 3 for j in range(64)], 0.25)).alias("margin"))


def _sv(spark, sf, n=8):
    rows = read(spark, sf, "embeddings").where(f"vec_id < {n}").orderBy("vec_id").collect()
    return np.array([r["embedding"] for r in rows], float), np.array([0.5 if r["vec_id"] % 2 == 0 else -0.75 for r in rows])


def _sv_sql(k: str, bias: str) -> str:
    return f"SELECT b.vec_id, round(SUM((CASE WHEN a.vec_id % 2 = 0 THEN 0.5 ELSE -0.75 END) * {k}) + {bias}, 5) AS margin FROM (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings WHERE vec_id < 8) a CROSS JOIN (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings) b GROUP BY 1"


@query(_sv_sql(f"exp(-{_SQ} / (2 * 1.1 * 1.1))", "0.1"))
def margin_gaussian(spark, sf):
    v, a = _sv(spark, sf)
    df = read(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return score.kernel_margins(df, v, a, 0.1, "gaussian", 1.1).select("vec_id", R(F.col("margin"), 5).alias("margin"))


@query(_sv_sql(_DOT, "-0.2"))
def margin_kernel_linear(spark, sf):
    v, a = _sv(spark, sf)
    df = read(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return score.kernel_margins(df, v, a, -0.2, "linear").select("vec_id", R(F.col("margin"), 5).alias("margin"))


@query(_sv_sql(_DOT, "-0.2"))
def linear_equivalence(spark, sf):
    """The coefficient form of the same model gives the kernel form's margins."""
    v, a = _sv(spark, sf)
    w = a @ v
    e = read(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return e.select("vec_id", R(score.dense_margin(F.col("x"), list(w), -0.2), 5).alias("margin"))


@query("SELECT vec_id, CAST(list_position(m, list_max(m)) - 1 AS INT) AS label FROM (SELECT vec_id, [embedding[1]::DOUBLE, embedding[2]::DOUBLE, embedding[3]::DOUBLE] AS m FROM embeddings)")
def ova_argmax(spark, sf):
    e = read(spark, sf, "embeddings").select("vec_id", F.slice("embedding", 1, 3).cast("array<double>").alias("m"))
    return e.select("vec_id", F.element_at(score.prediction_set(F.col("m"), [0, 1, 2], 1), 1)["label"].alias("label"))


@query("SELECT vec_id, len(m) AS labels, round(list_max(m), 6) AS best FROM (SELECT vec_id, [embedding[1]::DOUBLE, embedding[2]::DOUBLE, embedding[3]::DOUBLE] AS m FROM embeddings)")
def prediction_set(spark, sf):
    e = read(spark, sf, "embeddings").select("vec_id", score.prediction_set(F.slice("embedding", 1, 3).cast("array<double>"), [0, 1, 2], 3).alias("s"))
    return e.select("vec_id", F.size("s").cast("bigint").alias("labels"), R(F.element_at("s", 1)["margin"]).alias("best"))


@query("""SELECT vec_id, CASE WHEN v0 >= v1 AND v0 >= v2 AND (v0 > v1 OR s0 >= s1) AND (v0 > v2 OR s0 >= s2) THEN 0 WHEN v1 >= v2 AND v1 >= v0 AND (v1 > v2 OR s1 >= s2) AND (v1 > v0 OR s1 >= s0) THEN 1 ELSE 2 END AS label FROM (
 SELECT vec_id, (p >= 0)::INT + (q >= 0)::INT AS v0, (p < 0)::INT + (r >= 0)::INT AS v1, (q < 0)::INT + (r < 0)::INT AS v2, p + q AS s0, r - p AS s1, -q - r AS s2 FROM (SELECT vec_id, embedding[1]::DOUBLE AS p, embedding[2]::DOUBLE AS q, embedding[3]::DOUBLE AS r FROM embeddings))""")
def ovo_vote(spark, sf):
    """Pairwise margins (0|1, 0|2, 1|2) are the first three places of the vector."""
    m = models.Model("ovo", "gaussian", 1.0, 1.0, 0.0, [0, 1, 2], None, [0.0] * 3, np.zeros((0, 0)), np.zeros((0, 0)), weights=np.eye(3, 64), facts={"strategy": "ovo", "pairs": [[0, 1], [0, 2], [1, 2]]})
    e = read(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return models.predict_multiclass(m, e).select("vec_id", F.col("predicted").alias("label"))


@query(f"SELECT CAST(rank AS INT) AS rank, margin FROM (SELECT row_number() OVER (ORDER BY margin DESC) AS rank, margin FROM (SELECT DISTINCT round({_M}, 4) AS margin FROM lineitem)) WHERE rank <= 25")
def topk_margins(spark, sf):
    m = scored(spark, sf).select(R(F.col("margin"), 4).alias("margin")).distinct().orderBy(F.col("margin").desc()).limit(25)
    return m.withColumn("rank", F.row_number().over(Window.orderBy(F.col("margin").desc())))


@query("SELECT doc_id, round(CASE WHEN toxic = 1 THEN 2.5::DOUBLE * 4 ELSE 2.5::DOUBLE END, 6) AS upper_bound FROM labels")
def weighted_bounds(spark, sf):
    weights = F.create_map(F.lit(1), F.lit(4.0), F.lit(0), F.lit(1.0))
    return read(spark, sf, "labels").select("doc_id", R(F.lit(2.5) * F.element_at(weights, F.col("toxic").cast("int"))).alias("upper_bound"))


_SPREAD = ", ".join(f"stddev_samp({c}) * {w!r}::DOUBLE AS {c}" for c, w in _W.items())


@query(f"SELECT feature_name, round(weight, 6) AS weight FROM (UNPIVOT (SELECT {_SPREAD} FROM lineitem) ON {', '.join(_W)} INTO NAME feature_name VALUE weight) ORDER BY abs(weight) DESC, feature_name LIMIT 2")
def coef_topk(spark, sf):
    """The two largest coefficients of the lines' model, per standard deviation of their column."""
    stats = prep.fit_scale(read(spark, sf, "lineitem"), list(_W))
    m = models.Model("binary", "linear", 1.0, 1.0, 0.0, [1], None, [-4.0], np.zeros((0, 0)), np.zeros((0, 0)), weights=np.array([[w * stats[c][1] for c, w in _W.items()]]))
    return m.details(spark, list(_W)).select("feature_name", R(F.col("weight")).alias("weight")).limit(2)


@query("SELECT round(-4.0 - (SELECT avg(l_quantity) FROM lineitem) * 3.0 / (SELECT stddev_samp(l_quantity) FROM lineitem), 6) AS bias, round(3.0 / (SELECT stddev_samp(l_quantity) FROM lineitem), 6) AS weight")
def fold_scaling(spark, sf):
    w, b = score.fold_scaling({"l_quantity": 3.0, "l_tax": 0.0}, -4.0, prep.fit_scale(read(spark, sf, "lineitem"), ["l_quantity", "l_tax"]))
    return spark.createDataFrame([(round(b, 6), round(w["l_quantity"], 6))], "bias double, weight double")


# ---- measures; the target is the planted flag rule, the prediction the sign of the margin

_S = f"SELECT CASE WHEN l_discount >= 0.05 AND l_quantity > 20 THEN 1 ELSE -1 END AS y, round({_M}, 3) + 0.0 AS margin, CASE WHEN {_M} >= 0 THEN 1 ELSE -1 END AS predicted, l_returnflag, l_linestatus FROM lineitem"


def judged(spark, sf):
    m = scored(spark, sf)
    return m.select(F.when((F.col("l_discount") >= 0.05) & (F.col("l_quantity") > 20), 1).otherwise(-1).alias("y"), R(F.col("margin"), 3).alias("margin"), F.when(F.col("margin") >= 0, 1).otherwise(-1).alias("predicted"), "l_returnflag", "l_linestatus")


query(f"SELECT round(100 * avg((y = predicted)::INT::DOUBLE), 6) AS percent_correct FROM ({_S})", "accuracy")(lambda s, d: measure.accuracy(judged(s, d)).select(R(F.col("percent_correct")).alias("percent_correct")))
query(f"SELECT round(sqrt(avg((y - margin) * (y - margin))), 6) AS rmse FROM ({_S})", "rmse")(lambda s, d: measure.rmse(judged(s, d), "y", "margin").select(R(F.col("rmse")).alias("rmse")))
query(f"SELECT round(avg(abs(y - margin)), 6) AS mae FROM ({_S})", "mae")(lambda s, d: measure.mae(judged(s, d), "y", "margin").select(R(F.col("mae")).alias("mae")))
query(f"SELECT round(SUM(greatest(0, abs(y - margin) - 0.5)), 2) AS loss FROM ({_S})", "eps_loss")(lambda s, d: judged(s, d).agg(R(F.sum(measure.eps_loss(F.col("y"), F.col("margin"), 0.5)), 2).alias("loss")))
_AUC = "SELECT round((SUM(CASE WHEN y = 1 THEN r END) - p * (p + 1) / 2.0) / (p * q::DOUBLE), 6) AS auc FROM (SELECT y, rank() OVER (ORDER BY {m}) + (COUNT(*) OVER (PARTITION BY {m}) - 1) / 2.0 AS r FROM ({s})), (SELECT SUM((y = 1)::INT)::DOUBLE AS p, SUM((y <> 1)::INT)::DOUBLE AS q FROM ({s})) GROUP BY p, q"
query(_AUC.format(m="margin", s=_S), "auc_exact")(lambda s, d: measure.auc_exact(judged(s, d)).select(R(F.col("auc")).alias("auc")))
query(_AUC.format(m="least(greatest(floor((margin + 10) / (20.0 / 200)), 0), 199)", s=_S), "auc_binned")(lambda s, d: measure.auc_binned(judged(s, d), -10.0, 10.0, 200).select(R(F.col("auc")).alias("auc")))
query(f"SELECT margin, SUM(p) OVER (ORDER BY margin DESC)::BIGINT AS tp, SUM(q) OVER (ORDER BY margin DESC)::BIGINT AS fp FROM (SELECT margin, SUM((y = 1)::INT) AS p, SUM((y <> 1)::INT) AS q FROM ({_S}) GROUP BY 1)", "roc_points")(lambda s, d: measure.roc_points(judged(s, d)))
query(f"SELECT y, predicted, COUNT(*) AS n FROM ({_S}) GROUP BY 1, 2", "confusion")(lambda s, d: measure.confusion(judged(s, d)))
query(f"SELECT y, SUM((predicted = -1)::INT)::BIGINT AS negative, SUM((predicted = 1)::INT)::BIGINT AS positive FROM ({_S}) GROUP BY 1", "confusion_pivot")(lambda s, d: judged(s, d).groupBy("y").pivot("predicted", [-1, 1]).count().select("y", F.coalesce(F.col("-1"), F.lit(0)).alias("negative"), F.coalesce(F.col("1"), F.lit(0)).alias("positive")))
query(f"SELECT y, round(avg((y = predicted)::INT::DOUBLE), 6) AS recall FROM ({_S}) GROUP BY 1", "class_recall")(lambda s, d: measure.recall(judged(s, d)).select("y", R(F.col("recall")).alias("recall")))
query(f"SELECT round(avg(r), 6) AS balanced_accuracy FROM (SELECT avg((y = predicted)::INT::DOUBLE) AS r FROM ({_S}) GROUP BY y)", "balanced_accuracy")(lambda s, d: measure.balanced_accuracy(judged(s, d)).select(R(F.col("balanced_accuracy")).alias("balanced_accuracy")))
query(f"SELECT round(avg((margin < 0)::INT::DOUBLE), 6) AS outlier_rate FROM ({_S})", "outlier_rate")(lambda s, d: measure.outlier_rate(judged(s, d)).select(R(F.col("outlier_rate")).alias("outlier_rate")))
_V = f"SELECT CASE WHEN l_returnflag = 'A' THEN greatest(0, 1 - y * margin) WHEN l_returnflag = 'R' THEN greatest(0, y * margin - 1) ELSE abs(1 - y * margin) END AS violation FROM ({_S})"


def violated(spark, sf):
    state = F.when(F.col("l_returnflag") == "A", "lower").when(F.col("l_returnflag") == "R", "upper").otherwise("free")
    return judged(spark, sf).select(measure.violation(F.col("y"), F.col("margin"), state).alias("violation"))


query(f"SELECT round(avg(violation), 6) AS mean_violation, round(max(violation), 6) AS max_violation, SUM((violation > 0.001)::INT)::BIGINT AS violators FROM ({_V})", "kkt_violation")(
    lambda s, d: measure.violation_summary(violated(s, d)).select(R(F.col("mean_violation")).alias("mean_violation"), R(F.col("max_violation")).alias("max_violation"), "violators")
)
query(f"SELECT round(avg(violation), 6) AS mean_violation FROM ({_V})", "ws_avg_violation")(lambda s, d: violated(s, d).agg(R(F.avg("violation")).alias("mean_violation")))

# ---- working sets as DataFrames: rows in id order, from a random start with wrap-around

_WS = "SELECT event_id, greatest(0, value - 60) AS viol FROM events"
_START, _NEED = 137, 200
_ROT = f"SELECT event_id, viol, CASE WHEN viol > (SELECT avg(viol) FROM ({_WS})) THEN 1 WHEN viol > 0 THEN 2 END AS pass, (pos - {_START} + n) % n AS ord FROM (SELECT *, row_number() OVER (ORDER BY event_id) - 1 AS pos, COUNT(*) OVER () AS n FROM ({_WS}))"


def _viol(spark, sf):
    return read(spark, sf, "events").select("event_id", F.greatest(F.lit(0.0), F.col("value") - 60).alias("viol"))


@query(f"SELECT event_id FROM (SELECT event_id, row_number() OVER (ORDER BY pass, ord) AS r FROM ({_ROT}) WHERE pass IS NOT NULL) WHERE r <= {_NEED}")
def ws_select(spark, sf):
    """The sort-free choice of the solver, on a column of violations."""
    df = _viol(spark, sf)
    mean = df.agg(F.avg("viol")).first()[0]
    # a start in the middle of the ids: those before it come last
    first = df.orderBy("event_id").limit(_START + 1).agg(F.max("event_id")).first()[0]
    passed = df.where("viol > 0").select("event_id", F.when(F.col("viol") > F.lit(mean), 1).otherwise(2).alias("pass"), (F.col("event_id") < F.lit(first)).alias("wrapped"))
    return passed.orderBy("pass", "wrapped", "event_id").limit(_NEED).select("event_id")


@query(f"SELECT event_id FROM (SELECT event_id, row_number() OVER (ORDER BY viol DESC, event_id) AS r FROM ({_WS}) WHERE viol > 0) WHERE r <= {_NEED}")
def ws_select_top(spark, sf):
    return _viol(spark, sf).where("viol > 0").orderBy(F.col("viol").desc(), "event_id").limit(_NEED).select("event_id")


@query("SELECT event_id, rank FROM (SELECT event_id, rank, row_number() OVER (ORDER BY rank, event_id) AS r FROM (SELECT event_id, CASE WHEN value > 30 AND value < 90 THEN 0 WHEN value >= 90 THEN 1 ELSE 2 END AS rank FROM events WHERE event_id < 400)) WHERE r <= 200")
def ws_retain(spark, sf):
    """Multipliers are values cut to [0, 60]: free ones stay first, then bounded ones."""
    rows = read(spark, sf, "events").where("event_id < 400").orderBy("event_id").collect()
    beta = np.clip(np.array([r["value"] for r in rows]) - 30, 0, 60)
    kept = dl.retained(beta, np.full(len(beta), 60.0), np.arange(len(beta)), 200)
    rank = lambda i: 0 if 0 < beta[i] < 60 else 1 if beta[i] >= 60 else 2
    return spark.createDataFrame([(int(rows[i]["event_id"]), rank(i)) for i in kept], "event_id bigint, rank int")


@query("SELECT event_id, rank FROM (SELECT event_id, rank, row_number() OVER (ORDER BY rank, event_id) AS r FROM (SELECT event_id, CASE WHEN value > 30 AND value < 90 THEN 0 WHEN value >= 90 THEN 1 ELSE 2 END AS rank FROM events)) WHERE r <= 200")
def ws_retain_all(spark, sf):
    """The same retention over every event: each batch keeps its first 200, and the kept are cut once more."""

    def kept(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values("event_id", ignore_index=True)
        beta = np.clip(t["value"].to_numpy(float) - 30, 0, 60)
        t["rank"] = np.where((beta > 0) & (beta < 60), 0, np.where(beta >= 60, 1, 2)).astype("int32")
        return t.iloc[dl.retained(beta, np.full(len(beta), 60.0), np.arange(len(beta)), 200)]

    part = read(spark, sf, "events").select("event_id", "value").mapInPandas(lambda ts: map(lambda t: kept(t)[["event_id", "value"]], ts), "event_id bigint, value double")
    return spark.createDataFrame(kept(part.toPandas())[["event_id", "rank"]], "event_id bigint, rank int")


@query("SELECT n, least(n, greatest(2, floor(41943040 / (8 * n))))::BIGINT AS size FROM (SELECT COUNT(*) AS n FROM events UNION ALL SELECT COUNT(*) FROM lineitem)")
def ws_size(spark, sf):
    ns = [read(spark, sf, t).count() for t in ("events", "lineitem")]
    return spark.createDataFrame([(n, dl.working_set_size(n, "gaussian")) for n in ns], "n bigint, size bigint")


@query(None)
def shrink_active(spark, sf):
    """Variables that the solver has not set aside, round by round, with and without shrinking; a study of the solver, on labelled documents (5,000 at most)."""
    rows = frames.doc_quality(spark, sf).orderBy("row_id").limit(5_000).collect()
    x, y = np.array([r["x"] for r in rows], float), np.array([r["y"] for r in rows])
    x = (x - x.mean(0)) / np.maximum(x.std(0), 1e-9)
    out = []
    for after in (5, None):
        s = dl.decompose(dl.binary(x, y, 2.0), dl.Kernel("gaussian", 2.0), tol=1e-3, size=20, shrink_after=after)
        out += [("shrinking" if after else "all", t["round"], t["active"], t["max"], s.objective) for t in s.trace]
    return spark.createDataFrame(out, "method string, round int, active int, max_violation double, objective double")


@query("SELECT row_key FROM (SELECT l_orderkey || '-' || l_partkey || '-' || l_suppkey || '-' || l_linenumber AS row_key, row_number() OVER (ORDER BY abs(" + _M + "), l_orderkey, l_partkey, l_suppkey, l_linenumber) AS r FROM lineitem) WHERE r <= 20")
def nearest_boundary(spark, sf):
    """One round of full-scan active sampling: the records nearest to the boundary."""
    ids = _ID.split(", ")
    return scored(spark, sf).orderBy(F.abs("margin"), *ids).limit(20).select(F.concat_ws("-", *ids).alias("row_key"))


# ---- trained models against closed forms, certificates and controls


@query("SELECT 2.0::DOUBLE AS w, -51.0::DOUBLE AS b")
def hard_margin_1d(spark, sf):
    """Two groups of integers split at 25 and 26: the widest margin has slope 2 and crosses at 25.5."""
    distinct = frames.line_1d(spark, sf).groupBy("x", "y").agg(F.min("row_id").alias("row_id"))
    rows = distinct.orderBy("row_id").collect()
    x, y = np.array([r["x"] for r in rows], float), np.array([r["y"] for r in rows])
    s = dl.decompose(dl.binary(x, y, 1e6), dl.Kernel("linear"), tol=1e-6)
    return spark.createDataFrame([(round(float(((s.beta * y) @ x)[0]), 4), round(s.bias, 4))], "w double, b double")


@query("SELECT round(0.1 - 2 * 0.5 / (max(p_partkey % 1000) - min(p_partkey % 1000)), 4) AS slope FROM part")
def svr_closed_form(spark, sf):
    """Noise-free line in a tube of half-width 0.5: the flattest line inside it."""
    df = frames.part_price(spark, sf).withColumn("u", F.get("x", F.lit(0)))
    pts = sorted((r["u"], r["y"]) for r in df.select("u", F.round("y", 6).alias("y")).distinct().collect())
    x, y = np.array([[p[0] / 100] for p in pts]), np.array([p[1] for p in pts])
    s = dl.decompose(dl.regression(x, y, 1e5, 0.5), dl.Kernel("linear"), tol=1e-5)
    coef = s.beta[: len(y)] - s.beta[len(y) :]
    return spark.createDataFrame([(round(float(coef @ x[:, 0]) / 100, 4),)], "slope double")


_SIM = "SELECT a.value, SUM(exp(-pow((a.value - b.value) / 49, 2) / 2) * b.n) / SUM(b.n) AS sim FROM (SELECT DISTINCT value FROM events) a, (SELECT value, COUNT(*) AS n FROM events GROUP BY 1) b GROUP BY 1"


@query(f"SELECT value, round(sim - (SELECT max(sim) FROM ({_SIM})), 5) + 0.0::DOUBLE AS margin FROM ({_SIM})")
def oneclass_parzen_all(spark, sf):
    """At eta = 1 all multipliers are 1/n, so the margin of the solver is the mean similarity less its greatest; over every event (equal values are one variable with the sum of their bounds)."""
    rows = read(spark, sf, "events").groupBy("value").agg(F.count(F.lit(1)).alias("n")).orderBy("value").collect()
    x, m = np.array([[r["value"] / 49] for r in rows]), np.array([float(r["n"]) for r in rows])
    s = dl.decompose(dl.one_class(x, 1.0 / m.sum(), m), dl.Kernel("gaussian", 1.0), tol=1e-6)
    return spark.createDataFrame([(r["value"], round(float(f), 5) + 0.0) for r, f in zip(rows, s.margins, strict=True)], "value double, margin double")


@query(None)
def kkt_certificate(spark, sf):
    """Worst violation, distance from the constraints and duality figures of the three problems' solutions, on labelled documents (2,000 at most)."""
    rows = frames.doc_quality(spark, sf).orderBy("row_id").limit(2_000).collect()
    x, y = np.array([r["x"] for r in rows], float), np.array([r["y"] for r in rows])
    x = (x - x.mean(0)) / np.maximum(x.std(0), 1e-9)
    out = []
    for name, d in (("binary", dl.binary(x, y, 2.0)), ("regression", dl.regression(x, x[:, 0], 3.0, 0.1)), ("one_class", dl.one_class(x, 0.02))):
        s = dl.decompose(d, dl.Kernel("gaussian", 2.0), tol=1e-3, size=60)
        outside = float(max(0.0, -s.beta.min(), (s.beta - d.upper).max()))
        out.append((name, len(rows), s.trace[-1]["max"], float(abs(d.signs @ s.beta - d.total)), outside, s.objective))
    return spark.createDataFrame(out, "problem string, n int, max_violation double, off_constraint double, outside_bounds double, objective double")


@query(None)
def eta_bounds(spark, sf):
    """Over all events: the share below the margin is at most eta, that of support vectors at least. Equal values are one variable whose bound is the sum of theirs, which leaves the optimum as it is."""
    rows = read(spark, sf, "events").where("value is not null").groupBy("value").agg(F.count(F.lit(1)).alias("n")).orderBy("value").collect()
    x, m = np.array([[r["value"] / 49] for r in rows]), np.array([float(r["n"]) for r in rows])
    out = []
    for eta in (0.01, 0.05, 0.1):
        s = dl.decompose(dl.one_class(x, 1 / (eta * m.sum()), m), dl.Kernel("gaussian", 0.5), tol=1e-6)
        out.append((eta, int(m.sum()), float(m[s.margins < -1e-5].sum() / m.sum()), float(m[s.beta > 1e-9].sum() / m.sum())))
    return spark.createDataFrame(out, "eta double, n bigint, outlier_share double, vector_share double")


@query(None)
def outlier_rate_achieved(spark, sf):
    """The share of all events below the margin of a model that was asked for a rate."""
    df = frames.event_outlier(spark, sf)
    out = []
    for rate in (0.05, 0.1):
        m = models.fit_one_class(df, models.Options(outlier_rate=rate))
        out.append((rate, measure.outlier_rate(m.score(df)).first()[0]))
    return spark.createDataFrame(out, "wanted double, achieved double")


def split(df, key="row_id"):
    b = bucket("split", key)
    return df.where(b < 7), df.where(b >= 7)


@query(None)
def auc_quality_ok(spark, sf):
    train, test = split(frames.doc_quality(spark, sf), "text_key")
    m = models.fit_binary(train, models.Options(kernel="gaussian"))
    return spark.createDataFrame([(measure.auc_exact(m.score(test)).first()[0], m.sv_count)], "auc double, sv_count int")


@query(None)
def ring_gaussian_wins(spark, sf):
    """A disc in a plane: area under the curve of both kernels on all test rows."""
    train, test = split(frames.line_ring(spark, sf))
    o = {k: models.Options(kernel=k, pool=2_000, most_rows=2_000, linear_passes=50) for k in ("gaussian", "linear")}
    return spark.createDataFrame([(k, measure.auc_exact(models.fit_binary(train, o[k]).score(test)).first()[0]) for k in o], "kernel string, auc double")


@query(None)
def control_at_chance(spark, sf):
    """The labels of the embeddings are noise: no honest method tells them apart."""
    train, test = split(emb(spark, sf))
    m = models.fit_binary(train, models.Options(kernel="gaussian", scale=False))
    return spark.createDataFrame([(measure.auc_exact(m.score(test)).first()[0],)], "auc double")


_PAIR = "0.5 * exp(-pow(x, 2) / 8) + 0.5 * exp(-pow(x - 1, 2) / 8) - 0.3"


@query(f"SELECT event_id::VARCHAR AS row_id, round({_PAIR}, 6) AS margin FROM (SELECT event_id, (value - 50.0) / 49.0 AS x FROM events) ORDER BY {_PAIR}, event_id::VARCHAR LIMIT 20")
def outlier_topk(spark, sf):
    """The 20 least typical events for a model of two known vectors."""
    known = models.Model("one_class", "gaussian", 2.0, 0.5, 0.0, [1], None, [-0.3], np.array([[0.0], [1.0]]), np.array([[0.5], [0.5]]))
    return models.rank_outliers(known, frames.event_outlier(spark, sf), 20).select("row_id", (R(F.col("margin")) + F.lit(0.0)).alias("margin"))


@query(None)
def sv_count(spark, sf):
    train, _ = split(frames.doc_quality(spark, sf), "text_key")
    m = models.fit_binary(train, models.Options(kernel="gaussian"))
    return spark.createDataFrame([(m.sv_count, m.sigma, m.complexity)], "sv_count bigint, sigma double, complexity double")


@query(None)
def outlier_rank(spark, sf):
    df = frames.event_outlier(spark, sf)
    m = models.fit_one_class(df, models.Options(outlier_rate=0.1))
    return models.rank_outliers(m, df, 100).select("row_id", "margin")


# ---- builds over all rows, and the table function


@query("SELECT event_type, i::INT AS place, round(low * pow(high / low, i / 6.0), 6) AS value FROM (SELECT event_type, min(value) AS low, max(value) AS high FROM events WHERE value > 0 GROUP BY 1), range(0, 7) t(i)")
def grid_points(spark, sf):
    """The table function beside a table: a grid over the positive values of every kind of event."""
    from margin_engine.operators import distributed

    distributed.register(spark)
    read(spark, sf, "events").where("value > 0").groupBy("event_type").agg(F.min("value").alias("low"), F.max("value").alias("high")).createOrReplaceTempView("grid_ranges")
    return spark.sql("SELECT r.event_type, g.place, round(g.value, 6) AS value FROM grid_ranges r, LATERAL grid_points(r.low, r.high, 7) g")


@query(None)
def linear_rounds(spark, sf):
    """Outer rounds over all lines reach the planted threshold on quantity; the working set stays bounded."""
    from margin_engine.operators import distributed

    df = frames.line_1d(spark, sf).withColumn("x", F.array((F.get("x", F.lit(0)) - 25.5) / 14.4))
    m, trace = distributed.fit_linear_rounds(df, 100.0, rounds=4, most=2_000)
    percent = measure.accuracy(m.predict(df)).first()[0]
    return spark.createDataFrame([(t["round"], t["working_set"], t["violators"], t["unseen"], percent) for t in trace], "round int, working_set int, violators bigint, unseen bigint, percent_correct double")


@query(None)
def cascade(spark, sf):
    """Vectors of parts, solved again in a tree: percent correct on all test rows."""
    from margin_engine.operators import distributed

    train, test = split(frames.line_ring(spark, sf))
    m = distributed.fit_cascade(train, "gaussian", 0.9, 1.0, 4, 600)
    return spark.createDataFrame([(m.sv_count, measure.accuracy(m.predict(test)).first()[0])], "sv int, percent_correct double")
