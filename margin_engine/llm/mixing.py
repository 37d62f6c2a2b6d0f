"""Mixing sources to target weights by pivotal dependent rounding.

Every document of a source asks for ``target / source_size`` copies. The whole
part is taken; the fractional parts are rounded together: two documents meet,
word mass moves from one to the other in a random direction that keeps both
expectations, until one of them has a whole number of copies. The one that is
left meets the next. Blocks of documents do this in parallel, the residuals of
the blocks form the next level's blocks, and so on up a tree with one residual
per source, so a source's taken words differ from its target by less than one
document's size.

Edge cases: a null text has size 0 and is taken 0 times; a null source is a
source of its own, last in order; sources without words have target 0; an empty
table gives an empty result; repeated rows are numbered, dealt out by number and rounded one by one
(numbers come from a count, so any number of equal rows meets in no task); further columns of the input are kept out of the result unless
named in ``keep``. The windows over sources hold one short row per source: their number is the one thing here that must fit a task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from margin_engine.llm.shared import WORD, cut, small, table, unit

BLOCK = 96


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sized: DataFrame, cap: float = 3.0, weights: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(source, source_size, target): weights share all words, none above ``cap`` times its size.

    Water filling in closed form: with sources in order of size over weight, the
    first k are held at their caps and the rest share what is left by weight; k is the
    least number for which the next source stays within its cap. One row per
    source from here on, so the windows hold the list of sources only.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    named = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("at") % len(weights) + 1).cast("int"))
    per = per.withColumn("at", F.row_number().over(named) - 1).withColumn("weight", weight)
    level = Window.orderBy(F.col("source_size") / F.col("weight"), "at")
    every = Window.partitionBy()
    below = level.rowsBetween(Window.unboundedPreceding, -1)
    filled = (
        per.withColumn("all_size", F.sum("source_size").over(every))
        .withColumn("held", F.coalesce(F.sum("source_size").over(below), F.lit(0)) * F.lit(cap))
        .withColumn("open", F.sum("weight").over(level.rowsBetween(0, Window.unboundedFollowing)))
        .withColumn("place", F.row_number().over(level))
        .withColumn("rate", (F.col("all_size") - F.col("held")) / F.col("open"))
        .withColumn("fits", F.col("rate") * F.col("weight") <= F.col("source_size") * F.lit(cap))
        .withColumn("first_fit", F.min(F.when(F.col("fits"), F.col("place"))).over(every))
        .withColumn("open_rate", F.max(F.when(F.col("place") == F.col("first_fit"), F.col("rate"))).over(every))
    )
    target = F.when(F.col("place") >= F.col("first_fit"), F.col("open_rate") * F.col("weight")).otherwise(F.col("source_size") * F.lit(cap))
    return filled.select("source", F.col("source_size").cast("long").alias("source_size"), F.coalesce(target, F.lit(0.0)).cast("double").alias("target"))


def _meet(acc: Column, x: Column) -> Column:
    """One meeting of the residual ``acc.r`` with document ``x``; exactly one of them becomes whole."""
    r = acc["r"]
    a, b = r["p"] * r["size"], x["p"] * x["size"]
    a_room, b_room = r["size"] - a, x["size"] - b
    rise, fall = F.least(a_room, b), F.least(a, b_room)
    up = x["u"] * (rise + fall) < fall
    a_done = F.when(up, a_room <= b).otherwise(a <= b_room)

    def part(e: Column, p: Column) -> Column:
        return F.struct(e["row"].alias("row"), p.alias("p"), e["size"].alias("size"), e["u"].alias("u"))

    left_b = F.when(up, x["p"] - a_room / x["size"]).otherwise(x["p"] + a / x["size"])
    left_a = F.when(up, r["p"] + b / r["size"]).otherwise(r["p"] - b_room / r["size"])
    bounded = lambda p: F.greatest(F.lit(0.0), F.least(F.lit(1.0), p))
    residual = F.when(a_done, part(x, bounded(left_b))).otherwise(part(r, bounded(left_a)))
    whole_up = F.when(a_done, up).otherwise(~up)  # the whole one: a rises when up, b rises when not up
    decided = F.struct(F.when(a_done, r["row"]).otherwise(x["row"]).alias("row"), whole_up.cast("int").alias("extra"))
    return F.struct(residual.alias("r"), F.concat(acc["done"], F.array(decided)).alias("done"))


def _round_block(items: Column) -> Column:
    """Fold a block (largest documents first, so that what is left over is small)."""
    none = F.transform(F.slice(items, 1, 0), lambda e: F.struct(e["row"].alias("row"), F.lit(0).alias("extra")))
    first = F.struct(F.element_at(items, 1).alias("r"), none.alias("done"))
    return F.aggregate(F.slice(items, 2, 1 << 30), first, _meet)


def mix(docs: DataFrame, seed: int = 7, cap: float = 3.0, weights: tuple[int, ...] = (1, 2, 3), keep: tuple[str, ...] = ()) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, copies, taken (and ``keep``).

    ``docs`` needs doc_id, text, source. Copies are at most ``ceil(cap)`` and a
    source's expected copies are the same for all its documents.
    """
    rows = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), F.xxhash64("text").alias("mark"), *keep)
    # equal rows are counted and numbered; which of them is which makes no difference
    counted = rows.groupBy(*rows.columns).agg(F.count(F.lit(1)).alias("n"))
    sized = cut(counted.select(*rows.columns, F.explode(F.sequence(F.lit(1), F.col("n"))).alias("twin")))
    targets = cut(source_targets(sized, cap, weights))
    asked = (
        sized.join(small(targets.withColumnRenamed("source", "of"), 100_000), F.col("source").eqNullSafe(F.col("of")))
        .drop("of")
        .withColumn("ask", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
        .withColumn("base", F.when(F.col("size") > 0, F.floor("ask")).otherwise(F.lit(0)).cast("long"))
    )
    out = ["doc_id", "source", "size", "source_size", "target", "base", *keep]
    still = (F.col("size") > 0) & (F.col("ask") > F.col("base"))
    counted = sized.where(F.col("size") > 0).groupBy("source").count().agg(F.max("count")).first()[0] or 0
    payload = F.struct(*out)
    row_u = unit(F.lit(seed), F.col("doc_id"), F.col("mark"), F.col("twin"))
    item = F.struct(payload.alias("row"), (F.col("ask") - F.col("base")).alias("p"), F.col("size").cast("double").alias("size"), row_u.alias("u"))
    done = asked.where(~still).select(*out, F.lit(0).alias("extra"))
    level, blocks = 0, max(1, -(-counted // BLOCK))
    current = asked.where(still).select(F.col("source").alias("key"), F.xxhash64(F.lit(seed), "doc_id", "mark", "twin").alias("h"), item.alias("item"))
    parts = [done]
    while True:
        top = blocks <= 1
        block = F.lit(0) if top else F.pmod(F.xxhash64(F.lit(level), "h"), F.lit(blocks))
        folded = (
            current.groupBy("key", block.alias("block"))
            .agg(F.collect_list(F.struct((-F.col("item.size")).alias("o"), "h", "item")).alias("all"))
            .select("key", "block", _round_block(F.transform(F.array_sort("all"), lambda e: e["item"])).alias("f"))
        )
        folded = cut(folded)
        parts.append(folded.select(F.explode("f.done").alias("d")).select("d.row.*", "d.extra"))
        if top:
            last = folded.select("key", "f.r")
            u = unit(F.lit(seed), F.col("r.u"), F.lit(-1))
            parts.append(last.select("r.row.*", (u < F.col("r.p")).cast("int").alias("extra")))
            break
        current = folded.select(
            "key",
            F.xxhash64(F.lit(level + 1), F.col("f.r.u"), F.col("block")).alias("h"),
            F.struct(
                F.col("f.r.row").alias("row"), F.col("f.r.p").alias("p"), F.col("f.r.size").alias("size"),
                unit(F.lit(seed), F.col("f.r.u"), F.lit(level + 1)).alias("u"),
            ).alias("item"),
        )
        level, blocks = level + 1, max(1, -(-blocks // BLOCK))
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.unionByName(p)
    copies = F.col("base") + F.col("extra")
    return whole.select("doc_id", "source", "size", "source_size", "target", copies.alias("copies"), (copies * F.col("size")).alias("taken"), *keep)


def mixed(docs: DataFrame, seed: int = 7) -> DataFrame:
    """The mix itself: every document's row as often as it is taken, with the columns of ``docs``.

    Rows that repeat both doc_id and text share their copies evenly; what the even share leaves over goes
    to them at random, so their sum is right on average.
    """
    marked = docs.select("doc_id", "text", "source", F.xxhash64("text").alias("mx_mark"))
    taken = mix(marked, seed, keep=("mx_mark",)).groupBy(F.col("doc_id").alias("mx_id"), "mx_mark").agg(F.avg("copies").alias("mx_share")).where("mx_share > 0")
    numbered = docs.withColumn("mx_row", F.monotonically_increasing_id())
    joined = numbered.join(taken, numbered["doc_id"].eqNullSafe(taken["mx_id"]) & (F.xxhash64(numbered["text"]) == taken["mx_mark"]))
    copies = (F.floor(taken["mx_share"]) + (unit(F.lit(seed), taken["mx_id"], numbered["mx_row"]) < taken["mx_share"] - F.floor(taken["mx_share"])).cast("int")).cast("int")
    made = joined.select(*[numbered[c] for c in docs.columns], F.when(copies > 0, F.sequence(F.lit(1), copies)).otherwise(F.array().cast("array<int>")).alias("mx_times"))
    return made.select(*docs.columns, F.explode("mx_times").alias("mx_copy")).drop("mx_copy")


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "source", "copies")
