"""Text statistics and hashed terms."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

STATS = ["log_chars", "mean_word", "digit_share", "punct_share", "distinct_words", "distinct_lines", "upper_share"]


def _per(a: Column, b: Column) -> Column:
    return F.when(b == 0, F.lit(1.0)).otherwise(a.cast("double") / b)


def shape_stats(text: Column) -> dict[str, Column]:
    """Seven numbers about a text's shape (ASCII classes, so that any SQL engine agrees); empty denominators give 1."""
    chars = F.length(text)
    words = F.filter(F.split(text, r"[ \t\n\r]+"), lambda w: w != "")
    lines = F.split(text, "\n")
    drop = lambda pattern: chars - F.length(F.regexp_replace(text, pattern, ""))
    return {
        "log_chars": F.log1p(chars.cast("double")), "mean_word": _per(chars, F.size(words)), "digit_share": _per(drop("[0-9]"), chars),
        "punct_share": _per(drop(r"[!-/:-@\[-`{-~]"), chars), "distinct_words": _per(F.size(F.array_distinct(words)), F.size(words)),
        "distinct_lines": _per(F.size(F.array_distinct(lines)), F.size(lines)), "upper_share": _per(drop("[A-Z]"), chars),
    }


def tokens(text: Column) -> Column:
    """Lower-cased runs of ASCII letters and of letters beyond ASCII."""
    return F.regexp_extract_all(F.lower(text), F.lit(r"([a-z]+)"), F.lit(1))


def term_bucket(term: Column, dims: int) -> Column:
    """A portable hash place of a term in [0, dims)."""
    return (F.conv(F.substring(F.md5(term), 1, 8), 16, 10).cast("bigint") % dims).cast("int")


def _runs(values: Column, same) -> Column:
    """First places (from 0) of the runs of neighbours that are the same, and the array's size at the end."""
    n = F.size(values)
    fresh = F.filter(F.sequence(F.lit(0), n - 1), lambda i: (i == 0) | ~same(F.get(values, i), F.get(values, i - 1)))
    return F.concat(F.when(n > 0, fresh).otherwise(F.array().cast("array<int>")), F.array(n))


def once(value: Column, body) -> Column:
    """``body`` of a value that is worked out once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def held(name: str, value: Column) -> Column:
    """A column to select that is worked out once, however often what follows uses it (a projection alone is copied into its uses)."""
    return F.explode(F.array(value)).alias(name)


def unit_length(counts: Column) -> Column:
    """array<struct<b, v>>: term counts over their Euclidean length."""
    size = F.sqrt(F.aggregate(counts, F.lit(0.0), lambda a, e: a + e["count"] * e["count"]))
    return once(size, lambda n: F.transform(counts, lambda e: F.struct(e["b"].alias("b"), (e["count"] / n).alias("v"))))


def term_counts(text: Column, dims: int) -> Column:
    """array<struct<b, count>> by place: how often terms of each hash place occur. All inside the row; each distinct term is hashed once."""

    def merged(pairs: Column) -> Column:
        def add(starts: Column) -> Column:
            total = lambda j: F.aggregate(F.slice(pairs, F.get(starts, j) + 1, F.get(starts, j + 1) - F.get(starts, j)), F.lit(0).cast("bigint"), lambda a, e: a + e["count"])
            return F.transform(F.slice(starts, 1, F.size(starts) - 1), lambda s, j: F.struct(F.get(pairs, s)["b"].alias("b"), total(j).alias("count")))

        return once(_runs(pairs, lambda x, y: x["b"] == y["b"]), add)

    def counted(terms: Column) -> Column:
        def pair(starts: Column) -> Column:
            each = lambda s, j: F.struct(term_bucket(F.get(terms, s), dims).alias("b"), (F.get(starts, j + 1) - s).cast("bigint").alias("count"))
            return F.array_sort(F.transform(F.slice(starts, 1, F.size(starts) - 1), each))

        return once(_runs(terms, lambda x, y: x == y), pair)

    return once(once(F.array_sort(tokens(text)), counted), merged)
