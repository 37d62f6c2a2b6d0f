"""Threshold-scaled document fingerprints.

The sketch of a text keeps every five-word shingle hash below a fixed share of
the hash range, whatever the text's length, so sketches of texts of any two sizes were cut at the same
place: they merge by union and estimate containment without bias. Beside the hashes a sketch
holds the number of the text's distinct shingles, which an empty sketch alone would not tell.

A fingerprint reads ``number:hash,hash,...``, the hashes in 16 hex digits each, ascending.

Likeness is the share of the smaller sketch's hashes that the other one has too. A very short text may keep no hash at
all; then nothing can be estimated, and its likeness to another is 1 if their fingerprints are equal and 0 if not.

Edge cases: a null text counts as empty and has the fingerprint ``0:``;
two texts without words have likeness 1, one without words and one with words
0; rows that share a doc_id are ordered by text; null doc_ids come last;
a table of one row has itself as next document; an empty table gives an empty
result; columns of the input beyond doc_id and text are dropped.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm.ordering import with_next
from margin_engine.llm.shared import SPACE, table

WIDTH = 5
#: One hash in ``1 << SHARE_BITS`` is kept.
SHARE_BITS = 2
_LOWEST = -(1 << 63)
_LIMIT = _LOWEST + (1 << (64 - SHARE_BITS))


def _shingle_hashes(words: Column) -> Column:
    n = F.size(words)
    windows = F.transform(
        F.sequence(F.lit(1), F.greatest(n - (WIDTH - 1), F.lit(1))),
        lambda i: F.xxhash64(*[F.get(words, i + (j - 1)) for j in range(WIDTH)]),
    )
    return F.when(n == 0, F.array().cast("array<bigint>")).otherwise(windows)


def _bound(value: Column, body) -> Column:
    """``body`` over ``value`` evaluated once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def sketch(text: Column) -> Column:
    """struct(n, hashes): the number of distinct shingles, and the sorted hashes below the threshold."""

    def cut_down(hashes: Column) -> Column:
        return F.struct(F.size(hashes).alias("n"), F.array_sort(F.filter(hashes, lambda h: h <= _LIMIT)).alias("hashes"))

    words = F.filter(F.split(F.lower(text), SPACE), lambda w: w != "")
    return _bound(words, lambda w: _bound(F.array_distinct(_shingle_hashes(w)), cut_down))


def merged(a: Column, b: Column) -> Column:
    """The hashes of two texts taken together."""
    return F.array_sort(F.array_union(a["hashes"], b["hashes"]))


def written(s: Column) -> Column:
    """The sketch as text; unsigned order of the digits is the order of the hashes."""
    digits = lambda h: F.lpad(F.hex(h.bitwiseXOR(F.lit(_LOWEST))), 16, "0")
    return F.lower(F.concat(s["n"].cast("string"), F.lit(":"), F.array_join(F.transform(s["hashes"], digits), ",")))


def containment(a: Column, b: Column) -> Column:
    """Estimated share of the smaller text's shingles that the other one has too."""
    least = F.least(F.size(a["hashes"]), F.size(b["hashes"]))
    shared = F.size(F.array_intersect(a["hashes"], b["hashes"]))
    return F.when(least > 0, shared / least).otherwise((a == b).cast("double"))


def fingerprints(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text, of its edited text, and their likeness (see the query's contract)."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows, order = with_next(docs.select("doc_id", text.alias("text")), "doc_id", [F.col("text")])
    half = F.floor(F.length("text") / 2).cast("int")
    follower = F.coalesce(F.lead("text").over(order), F.lit(""))
    edited = F.concat(F.substring("text", F.lit(1), F.length("text") - half), F.substring(follower, F.lit(1), half))
    sketched = rows.withColumn("edited", edited).withColumn("own", sketch(F.col("text")))
    sketched = sketched.select(
        "doc_id", "bucket", "ghost", "text", "own", F.length("text").cast("long").alias("n_chars"), F.lead("own").over(order).alias("after"), "edited",
    ).where("ghost = 0")
    both = sketched.withColumn("other", sketch(F.col("edited")))
    return both.select(
        "doc_id", "n_chars", F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        written(F.col("own")).alias("fingerprint"), written(F.col("other")).alias("edited_fingerprint"),
        containment(F.col("own"), F.col("other")).alias("near_edited"), containment(F.col("own"), F.col("after")).alias("near_next"),
    )


def op2_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints(table(spark, sf_dir, "documents"))
