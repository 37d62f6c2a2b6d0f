"""Problem frames over the given tables: row_id, numeric columns or arrays, and a target.

Targets that the tables do not carry are planted: a rule over real columns. Frames
whose label is noise (``emb_label``, ``ord_total``) serve as negative controls.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.functions.text import STATS, held, once, shape_stats, term_counts, unit_length
from margin_engine.sources.tables import read

LINE_ID = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice"]
LINE_NUMERIC = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "p_size", "p_retailprice", "o_totalprice", "c_acctbal", "s_acctbal"]
LINE_CATEGORIES = ["l_returnflag", "l_linestatus", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_brand", "p_type", "c_nation", "s_nation", "c_region", "s_region"]


def line_row_id() -> F.Column:
    return F.concat_ws("-", *[F.col(c).cast("string") for c in LINE_ID[:4]], F.col("l_quantity").cast("bigint").cast("string"), F.round(F.col("l_extendedprice") * 100).cast("bigint").cast("string"))


def line_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``lineitem`` with its six dimension roles; nine numbers and eleven categories (118 exploded dimensions)."""
    t = lambda n: read(spark, sf_dir, n)
    nation = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    role = lambda p: F.broadcast(nation.select(F.col("n_nationkey").alias(f"{p}_key"), F.col("n_name").alias(f"{p}_nation"), F.col("r_name").alias(f"{p}_region")))
    star = (
        t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
        .join(role("c"), F.col("c_nationkey") == F.col("c_key")).join(role("s"), F.col("s_nationkey") == F.col("s_key"))
    )
    urgent = F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")
    y = F.when(((F.col("l_returnflag") == "R") & (F.col("l_discount") >= 0.05)) | (urgent & (F.col("l_quantity") > 35)), 1).otherwise(-1)
    return star.select(line_row_id().alias("row_id"), *[F.col(c).cast("double").alias(c) for c in LINE_NUMERIC], *LINE_CATEGORIES, y.alias("y"))


def line_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A disc around the centre of quantity and discount: no linear rule exists."""
    u = (F.col("l_quantity") - 25.5) / 24.5
    v = (F.col("l_discount") - 0.05) / 0.05
    df = read(spark, sf_dir, "lineitem").select(line_row_id().alias("row_id"), u.alias("u"), v.alias("v"))
    return df.select("row_id", F.array("u", "v").alias("x"), F.when(F.col("u") ** 2 + F.col("v") ** 2 < 0.6, 1).otherwise(-1).alias("y"))


def line_1d(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read(spark, sf_dir, "lineitem").select(line_row_id().alias("row_id"), F.array(F.col("l_quantity").cast("double")).alias("x"), "l_quantity")
    return df.select("row_id", "x", F.when(F.col("l_quantity") >= 26, 1).otherwise(-1).alias("y"))


def line_rare(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read(spark, sf_dir, "lineitem")
    x = F.array((F.col("l_quantity") - 25.5) / 14.43, (F.col("l_discount") - 0.05) / 0.0316, (F.col("l_tax") - 0.04) / 0.0258, (F.col("l_extendedprice") - 52500) / 27400)
    return df.select(line_row_id().alias("row_id"), x.alias("x"), F.when((F.col("l_quantity") == 50) & (F.col("l_discount") >= 0.09), 1).otherwise(-1).alias("y"))


def line_charge(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read(spark, sf_dir, "lineitem")
    x = F.array((F.col("l_extendedprice") - 52500) / 27400, (F.col("l_discount") - 0.05) / 0.0316, (F.col("l_tax") - 0.04) / 0.0258)
    return df.select(line_row_id().alias("row_id"), x.alias("x"), (F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.col("l_tax"))).alias("y"))


def part_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "part").select(F.col("p_partkey").cast("string").alias("row_id"), F.array((F.col("p_partkey") % 1000).cast("double")).alias("x"), F.col("p_retailprice").alias("y"))


def event_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    turn, day = F.radians(F.hour("ts") * 15.0), F.radians(F.dayofweek("ts") * (360.0 / 7))
    df = read(spark, sf_dir, "events")
    return df.select(F.col("event_id").cast("string").alias("row_id"), F.array(F.cos(turn), F.sin(turn), F.cos(day), F.sin(day)).alias("x"), F.col("value").alias("y"))


def order_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A target that nothing here explains: a control."""
    o = read(spark, sf_dir, "orders")
    turn = F.radians(F.month("o_orderdate") * 30.0)
    flags = [(F.col("o_orderpriority") == v).cast("double") for v in ("1-URGENT", "2-HIGH", "3-MEDIUM")] + [(F.col("o_orderstatus") == v).cast("double") for v in ("F", "O")]
    return o.select(F.col("o_orderkey").cast("string").alias("row_id"), F.array(*flags, F.cos(turn), F.sin(turn)).alias("x"), (F.col("o_totalprice") / 1000).alias("y"))


def doc_one_class(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents known to be good, and the unlabelled rest (y null), for one-class models of the known ones."""
    known = read(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max(F.when(F.col("quality") == 1, 1)).alias("y"))
    joined = doc_stats(spark, sf_dir).join(known, "doc_id", "left")
    return joined.select(F.col("doc_id").cast("string").alias("row_id"), "text_key", F.array(*STATS).alias("x"), "y")


def conversation_role(spark: SparkSession, sf_dir: str, dims: int = 64) -> DataFrame:
    """Messages as unit-length hashed term counts with their length, and who speaks."""
    t = read(spark, sf_dir, "conversations").where("role is not null")
    rows = t.select(F.concat_ws("-", "conv_id", "turn").alias("row_id"), F.col("role").alias("y"), F.log1p(F.length("text").cast("double")).alias("size"), held("e", once(term_counts(F.col("text"), dims), unit_length)))
    places = F.transform(F.sequence(F.lit(0), F.lit(dims - 1)), lambda i: F.coalesce(F.try_element_at(F.map_from_entries("e"), i), F.lit(0.0)))
    return rows.select("row_id", "y", F.concat(F.array(F.col("size") / 10), places).alias("x"))


def event_outlier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").select(F.col("event_id").cast("string").alias("row_id"), F.array((F.col("value") - 50.0) / 49.0).alias("x"))


def doc_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with their seven shape statistics; exact copies share ``text_key``."""
    docs = read(spark, sf_dir, "documents")
    return docs.select("doc_id", "lang", F.md5("text").alias("text_key"), *[c.alias(n) for n, c in shape_stats(F.col("text")).items()])


def doc_quality(spark: SparkSession, sf_dir: str, label: str = "quality") -> DataFrame:
    labels = read(spark, sf_dir, "labels").select("doc_id", F.when(F.col(label) == 1, 1).otherwise(-1).alias("y"))
    joined = doc_stats(spark, sf_dir).join(labels, "doc_id")
    return joined.select(F.col("doc_id").cast("string").alias("row_id"), "text_key", F.array(*STATS).alias("x"), "y")


def doc_terms(spark: SparkSession, sf_dir: str, dims: int = 512) -> DataFrame:
    """Documents as unit-length hashed term counts: row_id, text_key, lang, idx, val."""
    docs = read(spark, sf_dir, "documents").where(F.col("text").rlike("[A-Za-z]"))  # not by the counts: a filter on them would work them out twice
    rows = docs.select(F.col("doc_id").cast("string").alias("row_id"), F.md5("text").alias("text_key"), "lang", held("e", once(term_counts(F.col("text"), dims), unit_length)))
    return rows.select("row_id", "text_key", "lang", F.col("e.b").alias("idx"), F.col("e.v").alias("val"))


def embedding_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("string").alias("row_id"), F.col("embedding").cast("array<double>").alias("x"), F.col("label").alias("y"))


def baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with a nested map of brand to quantity."""
    lines = read(spark, sf_dir, "lineitem").join(read(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    per = lines.groupBy("l_orderkey", "p_brand").agg(F.sum("l_quantity").alias("q"))
    return per.groupBy("l_orderkey").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("p_brand", "q")))).alias("basket"))
