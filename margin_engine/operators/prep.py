"""Data preparation: encoding, scaling, clipping, selection, factorisation.

Each ``fit_*`` is one aggregate pass whose small result (statistics, a dictionary) goes to
the driver or a broadcast; each ``apply_*`` is a projection.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from margin_engine.functions.kernels import unit


def dictionary(df: DataFrame, categories: list[str], numeric: list[str] = ()) -> DataFrame:
    """(feature_id, source_col, category, kind): numbers first, then every category in order.

    One pass: (column, value) pairs are distinct before any shuffle of rows; ids come
    from a rank over the distinct pairs, whose number is the exploded dimensionality.
    """
    pairs = F.explode(F.array(*[F.struct(F.lit(i + len(numeric)).alias("at"), F.lit(c).alias("source_col"), F.col(c).cast("string").alias("category")) for i, c in enumerate(categories)]))
    cats = df.select(pairs.alias("p")).select("p.*").where("category is not null").distinct().withColumn("kind", F.lit("category"))
    if numeric:
        rows = [(i, c, None, "numeric") for i, c in enumerate(numeric)]
        cats = df.sparkSession.createDataFrame(rows, "at int, source_col string, category string, kind string").unionByName(cats)
    rank = F.row_number().over(Window.orderBy("at", "category")) - 1
    return cats.select(rank.cast("int").alias("feature_id"), "source_col", "category", "kind")


def encode_sparse(df: DataFrame, entries: DataFrame, categories: list[str], keep: list[str]) -> DataFrame:
    """One index per category column (not one column per category): keep, idx (sorted), val.

    An unknown or missing category has no index. The dictionary is turned into one
    literal map per column; callers check its size before.
    """
    maps: dict[str, dict[str, int]] = {c: {} for c in categories}
    for r in entries.where("kind = 'category'").collect():
        maps[r["source_col"]][r["category"]] = r["feature_id"]
    look = lambda c: F.try_element_at(F.create_map(*[F.lit(v) for kv in maps[c].items() for v in kv]), F.col(c).cast("string")) if maps[c] else F.lit(None).cast("int")
    idx = F.array_sort(F.array_compact(F.array(*[look(c) for c in categories])))
    return df.select(*keep, idx.alias("idx")).withColumn("val", F.transform("idx", lambda _: F.lit(1.0)))


def onehot_long(df: DataFrame, entries: DataFrame, categories: list[str], row_id: str) -> DataFrame:
    """(row_id, feature_id, value) by a broadcast join with the dictionary."""
    long = df.select(row_id, F.explode(F.array(*[F.struct(F.lit(c).alias("source_col"), F.col(c).cast("string").alias("category")) for c in categories])).alias("p")).select(row_id, "p.*")
    return long.join(F.broadcast(entries.where("kind = 'category'").select("source_col", "category", "feature_id")), ["source_col", "category"]).select(row_id, "feature_id", F.lit(1.0).alias("value"))


def dimension_count(df: DataFrame, categories: list[str], n_numeric: int = 0, nested: list[str] = (), approximate: bool = False) -> DataFrame:
    """Exploded dimensions: numbers, category values, and keys of nested maps."""
    count = F.approx_count_distinct if approximate else F.countDistinct
    total = sum((count(F.col(c)) for c in categories), F.lit(n_numeric))
    dims = df.agg(total.cast("bigint").alias("dims"))
    for c in nested:
        keys = df.select(F.explode(F.map_keys(c)).alias("k")).agg(count("k").alias("n"))
        dims = dims.crossJoin(keys).select((F.col("dims") + F.col("n")).alias("dims"))
    return dims


def explode_nested(df: DataFrame, row_id: str, nested: str) -> DataFrame:
    """(row_id, name, value) of a map column; rows with an empty or null map have no entries."""
    return df.select(row_id, F.explode(F.map_entries(nested)).alias("e")).select(row_id, F.col("e.key").alias("name"), F.col("e.value").alias("value"))


def nest_children(child: DataFrame, key: str, name: str, value: Column) -> DataFrame:
    """One row per parent key with a map of summed values by name."""
    per = child.groupBy(key, name).agg(F.sum(value).alias("v"))
    return per.groupBy(key).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct(name, "v")))).alias("nested"))


def pack(df: DataFrame, row_id: str) -> DataFrame:
    """Long entries (row_id, feature_id, value) to sorted (idx, val); zeros are not stored."""
    rows = df.where("value <> 0").groupBy(row_id).agg(F.array_sort(F.collect_list(F.struct("feature_id", "value"))).alias("e"))
    return rows.select(row_id, F.col("e.feature_id").alias("idx"), F.col("e.value").alias("val"))


def unpack(df: DataFrame, row_id: str) -> DataFrame:
    return df.select(row_id, F.explode(F.arrays_zip("idx", "val")).alias("e")).select(row_id, F.col("e.idx").alias("feature_id"), F.col("e.val").alias("value"))


def fit_scale(df: DataFrame, columns: list[str], how: str = "zscore") -> dict[str, tuple[float, float]]:
    """(shift, scale) per column in one aggregate; a constant column has scale 1."""
    made = []
    for c in columns:
        v = F.col(c).cast("double")
        shift, scale = {"zscore": (F.avg(v), F.stddev_samp(v)), "minmax": (F.min(v), F.max(v) - F.min(v)), "maxabs": (F.lit(0.0), F.max(F.abs(v)))}[how]
        made += [shift.alias(f"{c}_shift"), scale.alias(f"{c}_scale")]
    row = df.agg(*made).first()
    return {c: (float(row[f"{c}_shift"] or 0.0), float(row[f"{c}_scale"] or 0.0) or 1.0) for c in columns}


def scaled(column: str, stats: dict[str, tuple[float, float]]) -> Column:
    """A missing number becomes the training mean, 0 after z-scoring."""
    shift, scale = stats[column]
    return (F.coalesce(F.col(column).cast("double"), F.lit(shift)) - F.lit(shift)) / F.lit(scale)


def apply_scale(df: DataFrame, stats: dict[str, tuple[float, float]]) -> DataFrame:
    return df.withColumns({c: scaled(c, stats) for c in stats})


def fit_scale_array(df: DataFrame, x: str, d: int) -> list[tuple[float, float]]:
    """z-score statistics of an array column's places."""
    row = df.agg(*[f(F.get(x, F.lit(j))).alias(f"{n}{j}") for j in range(d) for n, f in (("m", F.avg), ("s", F.stddev_samp))]).first()
    return [(float(row[f"m{j}"] or 0.0), float(row[f"s{j}"] or 0.0) or 1.0) for j in range(d)]


def scale_array(x: str, stats: list[tuple[float, float]]) -> Column:
    return F.array(*[(F.get(x, F.lit(j)) - F.lit(m)) / F.lit(s) for j, (m, s) in enumerate(stats)])


def clip_bounds(df: DataFrame, column: str, low: float, high: float, exact: bool = False) -> tuple[float, float]:
    """Nearest-rank quantiles; approximate at scale, exact on request."""
    if not exact:
        a, b = df.select(F.percentile_approx(column, [low, high], 100_000)).first()[0]
        return float(a), float(b)
    from pyspark.sql.window import Window as W

    ranked = df.where(F.col(column).isNotNull()).select(F.col(column).alias("v"), F.row_number().over(W.orderBy(column)).alias("r"), F.count(F.lit(1)).over(W.partitionBy()).alias("n"))
    row = ranked.agg(F.min(F.when(F.col("r") >= F.ceil(low * F.col("n")), F.col("v"))), F.min(F.when(F.col("r") >= F.ceil(high * F.col("n")), F.col("v")))).first()
    return float(row[0]), float(row[1])


def winsorised(column: Column, bounds: tuple[float, float]) -> Column:
    return F.least(F.greatest(column, F.lit(bounds[0])), F.lit(bounds[1]))


def trimmed(column: Column, bounds: tuple[float, float]) -> Column:
    return F.when(column.between(*bounds), column)


def power(column: Column, how: str = "log", lam: float = 0.5) -> Column:
    """Long-tail transformations: signed log, signed root, Box-Cox (on values >= 0, shifted by one)."""
    if how == "log":
        return F.signum(column) * F.log1p(F.abs(column))
    if how == "root":
        return F.signum(column) * F.sqrt(F.abs(column))
    return (F.pow(column + 1, F.lit(lam)) - 1) / F.lit(lam) if lam else F.log1p(column)


def mdl_importance(df: DataFrame, attributes: list[str], target: str) -> DataFrame:
    """(attribute, gain): bits saved on the target by knowing the (binned) attribute, less its model cost; not below 0.

    The cost is half a log2(n) for every free parameter: (bins - 1) * (classes - 1).
    """
    long = df.select(F.col(target).alias("y"), F.explode(F.array(*[F.struct(F.lit(a).alias("attribute"), F.col(a).cast("string").alias("bin")) for a in attributes])).alias("p")).select("y", "p.*")
    cells = long.groupBy("attribute", "bin", "y").agg(F.count(F.lit(1)).alias("n"))
    by_bin = cells.groupBy("attribute", "bin").agg(F.sum("n").alias("nb"), F.sum(F.col("n") * F.log2("n")).alias("h"))
    left = by_bin.groupBy("attribute").agg((F.sum(F.col("nb") * F.log2("nb")) - F.sum("h")).alias("given"), F.count(F.lit(1)).alias("bins"), F.sum("nb").alias("total"))
    by_y = cells.groupBy("attribute", "y").agg(F.sum("n").alias("ny")).groupBy("attribute").agg(F.sum(F.col("ny") * F.log2("ny")).alias("hy"), F.count(F.lit(1)).alias("classes"))
    both = left.join(by_y, "attribute")
    alone = F.col("total") * F.log2("total") - F.col("hy")
    cost = 0.5 * F.log2("total") * (F.col("bins") - 1) * (F.col("classes") - 1)
    return both.select("attribute", F.greatest(F.lit(0.0), alone - F.col("given") - cost).alias("gain"))


def nmf(x: np.ndarray, rank: int, rounds: int = 100, seed: int = 1) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """Non-negative factorisation of a bounded block by multiplicative updates; the error never rises."""
    rng = np.random.default_rng(seed)
    w, h = rng.random((x.shape[0], rank)) + 0.1, rng.random((rank, x.shape[1])) + 0.1
    errors = []
    for _ in range(rounds):
        h *= (w.T @ x) / (w.T @ w @ h + 1e-12)
        w *= (x @ h.T) / (w @ (h @ h.T) + 1e-12)
        errors.append(float(((x - w @ h) ** 2).sum()))
    return w, h, errors


def nmf_project(df: DataFrame, keep: list[str], x: str, basis: np.ndarray, rounds: int = 30) -> DataFrame:
    """Row factors for a fixed (small, broadcast) basis: every row is solved on its own, so one pass and no shuffle."""
    gram = basis @ basis.T

    def run(frames):
        for t in frames:
            block = np.array(t[x].tolist(), dtype=float).reshape(len(t), basis.shape[1])
            w = np.full((len(t), len(basis)), 0.5)
            for _ in range(rounds):
                w *= (block @ basis.T) / (w @ gram + 1e-12)
            yield t[keep].assign(factors=list(w))

    types = dict(df.dtypes)
    return df.select(*keep, x).mapInPandas(run, ", ".join(f"{c} {types[c]}" for c in keep) + ", factors array<double>")


__all__ = [n for n in dir() if not n.startswith("_")] + ["unit"]
