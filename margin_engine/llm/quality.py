"""Document quality by hierarchical empirical Bayes over sites.

A logistic regression on text statistics gives each document its own evidence. All
documents' evidence is then pooled by host and by path below the host: a host's posterior
is the mean of its documents' probabilities shrunk towards the global mean, a path's is
shrunk towards its host's posterior. The strength of each prior is estimated from
the groups themselves (method of moments on their means), so hosts with few
documents stay near the global rate and large ones speak for themselves. A
document's score adds the evidence of its host and path to its own, on the log-odds scale;
the document itself is left out of that evidence, so it is not counted twice and a lone document does not confirm itself.
``from_url`` takes host and path from an address.

Edge cases: a null text has the statistics of an empty one; a null host or path is a
group of its own; with one group only, or groups that don't differ, the priors take
all and a score is the document's own; without labels of both kinds the evidence
is the label's rate; an empty table gives an empty result; repeated rows count as
often as they stand; other columns are dropped.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm import textkit as tk
from margin_engine.llm.rules import FEATURES, base_counts, features
from margin_engine.llm.shared import cut, small, table
from margin_engine.llm.training import arrow_map, labelled_sample

RIDGE, STEPS = 1.0, 30
#: Share of the site's log-odds that is added to a document's own.
SITE_WEIGHT = 0.5
MOST_GROUPS = 100_000


def _logit(p: Column) -> Column:
    return F.log(p / (1 - p))


def _shrunk(total: str, n: str, strength: Column, prior: Column, without: Column | None = None) -> Column:
    """A group's mean drawn to its prior, kept off 0 and 1; ``without`` is a member to leave out."""
    s, count = (F.col(total), F.col(n)) if without is None else (F.col(total) - without, F.col(n) - 1)
    return F.greatest(F.lit(0.001), F.least(F.lit(0.999), (s + strength * prior) / (count + strength)))


def from_url(url: Column) -> tuple[Column, Column]:
    """(host, path): the host in lower case without a leading www, and the first folder below it; empty where the url has none."""
    host = F.regexp_replace(F.lower(F.coalesce(F.try_parse_url(url, F.lit("HOST")), F.lit(""))), r"^www\.", "")
    return host, F.regexp_extract(F.coalesce(F.try_parse_url(url, F.lit("PATH")), F.lit("")), "^/([^/]+)/", 1)


def fit_logistic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(mean, scale, weights with the intercept last) by ridge-penalised Newton steps."""
    mean, scale = x.mean(0), x.std(0)
    scale[scale == 0] = 1.0
    z = np.column_stack([(x - mean) / scale, np.ones(len(x))])
    w, penalty = np.zeros(z.shape[1]), np.full(z.shape[1], RIDGE)
    penalty[-1] = 1e-6
    for _ in range(STEPS):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve(z.T @ (z * (p * (1 - p) + 1e-9)[:, None]) + np.diag(penalty), z.T @ (y - p) - penalty * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return mean, scale, w


def train(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    sample, width = labelled_sample(docs, labels, "quality"), len(FEATURES)

    def measured(data, offsets):
        counts, words = base_counts(data, offsets)
        return {"x": pa.FixedSizeListArray.from_arrays(pa.array(features(data, offsets, counts, words).ravel()), width).cast(pa.list_(pa.float64()))}

    rows = arrow_map(sample, "text", ["doc_id", "y"], "doc_id bigint, y int, x array<double>", measured).orderBy("doc_id", "y").toPandas()
    if rows["y"].nunique() < 2:
        rate = float(np.clip(rows["y"].mean() if len(rows) else 0.5, 0.01, 0.99))
        return np.zeros(width), np.ones(width), np.append(np.zeros(width), np.log(rate / (1 - rate)))
    return fit_logistic(np.array(rows["x"].tolist()), rows["y"].to_numpy(float))


def evidence(docs: DataFrame, model: tuple[np.ndarray, np.ndarray, np.ndarray]) -> DataFrame:
    """(doc_id, host, path, own): each row's own probability, kept off 0 and 1."""
    mean, scale, weights = model
    def body(data, offsets):
        counts, words = base_counts(data, offsets)
        z = (features(data, offsets, counts, words) - mean) / scale
        return {"own": np.clip(1 / (1 + np.exp(-np.clip(z @ weights[:-1] + weights[-1], -30, 30))), 0.001, 0.999)}

    types = dict(docs.dtypes)
    return arrow_map(docs, "text", ["doc_id", "host", "path"], f"doc_id {types['doc_id']}, host string, path string, own double", body)


def posteriors(own: DataFrame) -> DataFrame:
    """(host, path, host_quality, path_quality, host_docs, path_docs, global_quality): one row per path.

    Documents meet in sums by path only (with partial aggregation, so a hot host is no
    hot task); hosts and the global rate are sums of those. The prior strengths come
    from one row of global moments.
    """
    paths = cut(own.groupBy("host", "path").agg(F.count(F.lit(1)).alias("n"), F.sum("own").alias("s"), F.sum(F.col("own") * F.col("own")).alias("ss")))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("host_docs"), F.sum("s").alias("host_s"))
    whole = paths.agg(F.sum("n").alias("all_n"), F.sum("s").alias("all_s"), F.sum("ss").alias("all_ss"))
    host_moments = hosts.agg(
        F.count(F.lit(1)).alias("n_hosts"), F.sum(F.pow(F.col("host_s"), 2) / F.col("host_docs")).alias("between"), F.sum(F.pow(F.col("host_docs"), 2)).alias("squares"),
    )
    path_moments = paths.agg(F.count(F.lit(1)).alias("n_paths"), F.sum(F.pow(F.col("s"), 2) / F.col("n")).alias("path_between"), F.sum(F.pow(F.col("n"), 2)).alias("path_squares"))
    m = whole.crossJoin(host_moments).crossJoin(path_moments).first()  # three rows of one row each
    n = m["all_n"] or 0
    centre = float(np.clip(m["all_s"] / n, 0.001, 0.999)) if n else 0.5

    def strength(groups: int, between: float, squares: float) -> float:
        """Within variance over between variance (analysis of variance for unequal groups)."""
        if not n or groups < 2 or n <= groups:
            return 1e6
        within = max(m["all_ss"] - between, 0.0) / (n - groups)
        effective = (n - squares / n) / (groups - 1)
        spread = ((between - m["all_s"] ** 2 / n) / (groups - 1) - within) / effective
        return float(np.clip(within / spread, 1.0, 1e6)) if spread > 0 else 1e6

    of_host = strength(m["n_hosts"], m["between"], m["squares"])
    of_path = strength(m["n_paths"], m["path_between"], m["path_squares"])
    hosts = hosts.withColumn("host_quality", _shrunk("host_s", "host_docs", F.lit(of_host), F.lit(centre)))
    hosts = hosts.select(F.col("host").alias("h"), "host_docs", "host_s", "host_quality")
    joined = paths.join(hosts, F.col("host").eqNullSafe(F.col("h"))).drop("h")
    path_quality = _shrunk("s", "n", F.lit(of_path), F.col("host_quality"))
    return joined.select(
        "host", "path", "host_quality", path_quality.alias("path_quality"), "host_docs", F.col("n").alias("path_docs"), F.lit(centre).alias("global_quality"),
        "host_s", F.col("s").alias("path_s"), F.lit(of_host).alias("host_strength"), F.lit(of_path).alias("path_strength"),
    )


def site_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Every row's own, host and path quality and their combination.

    ``docs`` needs doc_id, text, host and path.
    """
    own = cut(evidence(docs, train(docs, labels)))
    sites = small(cut(posteriors(own)), MOST_GROUPS)
    sites = sites.withColumnRenamed("host", "h").withColumnRenamed("path", "p")
    joined = own.join(sites, own["host"].eqNullSafe(F.col("h")) & own["path"].eqNullSafe(F.col("p"))).drop("h", "p")
    others = _shrunk("path_s", "path_docs", F.col("path_strength"), _shrunk("host_s", "host_docs", F.col("host_strength"), F.col("global_quality"), F.col("own")), F.col("own"))
    site = _logit(others) - _logit(F.col("global_quality"))
    score = 1 / (1 + F.exp(-(_logit(F.col("own")) + F.lit(SITE_WEIGHT) * site)))
    return joined.withColumn("score", score).withColumn("kept", F.col("score") >= 0.5)


def op5_site_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sources are the hosts, and a source's languages the paths below it."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", F.col("source").alias("host"), F.col("lang").alias("path"))
    scored = site_scores(docs, table(spark, sf_dir, "labels"))
    return scored.select("doc_id", "host", "path", "own", "host_quality", "path_quality", "host_docs", "path_docs", "score", "kept")
