"""Deletion of repeated line runs through a suffix array over line-ID sequences.

A document is its sequence of non-blank lines, each line an ID of 128 bits. Only lines that stand
somewhere else too can belong to a repeated run, so the suffixes that begin with such a line are
put in order; all other lines, and the ends of documents, end a run and are equal to nothing.

*Prefix doubling.* A suffix's rank is the number of suffixes before it, first by one line. In round
k the pair (own rank, rank of the suffix ``2**k`` lines on) orders by twice as many lines. The second rank stands in the
document's own row, so a round is a count of the distinct pairs, their order (ranges of pairs, no single task), and a
join of the new ranks. A suffix that is alone in its rank, or whose run ends within the lines looked at, is settled; a
document without unsettled suffixes leaves the loop, so rounds follow the logarithm of the longest run.

*Common prefixes.* Two neighbours in the order share ``2**k`` lines if they had one rank in round k. Going down
through the rounds' ranks adds up the length exactly. A neighbour pair below ``least_lines`` ends an interval of the array;
all suffixes of an interval share their first ``least_lines`` lines. The first of them in order of
(doc_id, text hash, place) stays, the run at each other one is deleted: over all intervals these are all later
copies of all maximal runs of ``least_lines`` lines or more. A document can lose a run it repeats itself. ``repeated_runs`` lists the maximal
runs themselves: the longest common prefix with either neighbour is the longest run that a place shares with any other.

Edge cases: a null text stays null; blank lines are never IDs and never deleted;
rows that repeat both doc_id and text are one occurrence and fare alike; null
doc_ids come first in the order; other columns are untouched, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from margin_engine.llm.ordering import in_parts, running
from margin_engine.llm.shared import cut, drop, table

LEAST_LINES = 1
#: Of a line with a character that is no white space.
FULL = r"[^\x20\x09-\x0D]"
_ = "ld_"  # prefix of this operator's working columns


def mark_of(text: Column) -> Column:
    """Tells texts of one doc_id apart."""
    return F.struct(F.xxhash64(text).alias("x"), F.xxhash64(F.lit(1), text).alias("y"))


def line_ids(docs: DataFrame) -> DataFrame:
    """(doc_id, mark, lines, d): the IDs of a document's non-blank lines, one row for rows that repeat doc_id and text; ``d`` numbers them in order of (doc_id, mark)."""
    lines = F.filter(F.split("text", "\n", -1), lambda x: x.rlike(FULL))
    ids = F.transform(lines, lambda x: F.struct(F.xxhash64(x).alias("x"), F.xxhash64(F.lit(1), x).alias("y")))
    rows = docs.where(F.col("text").isNotNull()).select("doc_id", mark_of(F.col("text")).alias("mark"), ids.alias("lines"))
    held = cut(rows.groupBy("doc_id", "mark").agg(F.first("lines").alias("lines")))
    # a row's number in its range, below the range's own number, so no task counts all rows
    numbered = cut(held.repartitionByRange("doc_id", "mark").sortWithinPartitions("doc_id", "mark").withColumn("d", F.monotonically_increasing_id()))
    drop(held)
    return numbered


def _rows(suffixes: DataFrame) -> DataFrame:
    """(d, places, ranks, live, top): suffixes gathered per document, by place."""
    row = F.array_sort(F.collect_list(F.struct("place", "rank", "live", "top")))
    return suffixes.groupBy("d").agg(row.alias("row")).select("d", F.col("row.place").alias("places"), F.col("row.rank").alias("ranks"), F.col("row.live").alias("live"), F.col("row.top").alias("top"))


def first_ranks(numbered: DataFrame) -> DataFrame:
    """The ranks by one line, of the lines that stand at two places or more."""
    lines = numbered.select("d", F.posexplode("lines").alias("place", "id"))
    repeated = lines.groupBy("id").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    named = running(repeated, ["id"], "n").select("id", F.col("before").alias("rank"))
    return cut(_rows(lines.join(named, "id").select("d", "place", "rank", F.lit(True).alias("live"), F.lit(0).alias("top"))))


def _doubled(rows: DataFrame, round_: int) -> DataFrame:
    """The next round's rows, from ranks by ``2**round_`` lines; ``top`` is the last round in which a suffix was unsettled."""
    span = 1 << round_
    at = F.sequence(F.lit(0), F.size("places") - 1)
    within = lambda i, n: F.get("places", i + n) == F.get("places", i) + n
    then = lambda i: F.when(F.get("live", i) & within(i, span), F.get("ranks", i + span))
    whole = lambda i: F.coalesce(within(i, 2 * span - 1), F.lit(False))
    each = F.transform(at, lambda i: F.struct(*[F.get(c, i).alias(n) for c, n in (("places", "place"), ("ranks", "rank"), ("live", "live"), ("top", "top"))], then(i).alias("then"), whole(i).alias("whole")))
    suffixes = rows.select("d", F.explode(each).alias("s")).select("d", "s.*")
    # a run's end (no second rank) comes first, so those keep their rank; the order among equals is that of their places
    pairs = suffixes.where("live").groupBy("rank", F.coalesce("then", F.lit(-1)).alias("then")).agg(F.count(F.lit(1)).alias("n"))
    named = running(pairs, ["rank", "then"], "n", "rank").where("then >= 0").select("rank", "then", (F.col("rank") + F.col("before")).alias("to"), (F.col("n") > 1).alias("more"))
    live = F.coalesce(F.col("more") & F.col("whole"), F.lit(False))
    moved = suffixes.join(named, ["rank", "then"], "left").select("d", "place", F.coalesce("to", "rank").alias("rank"), live.alias("live"), F.when(live, F.lit(round_ + 1)).otherwise(F.col("top")).alias("top"))
    return cut(_rows(moved))


def suffix_array(numbered: DataFrame) -> DataFrame:
    """(d, place, rank, up, down): suffixes that begin with a repeated line, in order of (rank, d, place), of documents as ``line_ids`` numbers them.

    ``up`` and ``down`` are the lines a suffix shares with the one before it and after it in this order.
    """
    tables, rounds = [first_ranks(numbered)], []
    open_ = F.exists("live", lambda x: x)
    settled = tables[0].where(~open_)
    while not (rows := tables[-1].where(open_)).isEmpty():
        rounds.append(rows)
        tables.append(_doubled(rows, len(rounds) - 1))
        settled = settled.unionByName(tables[-1].where(~open_))
    flat = settled.select("d", F.explode(F.arrays_zip("places", "ranks", "top")).alias("s")).select("d", F.col("s.places").alias("place"), F.col("s.ranks").alias("rank"), F.col("s.top").alias("top"))
    array = _common_prefixes(in_parts(flat, ["rank", "d", "place"]), rounds)
    for t in tables:
        drop(t)
    return array


def _common_prefixes(parts: DataFrame, rounds: list[DataFrame]) -> DataFrame:
    order = Window.partitionBy("part").orderBy("rank", "d", "place")
    one = F.struct("d", "place", "top")
    # the last suffix of each range stands before the first one of the next range that has rows
    lasts = parts.groupBy("part").agg(F.max(F.struct("rank", "d", "place", "top")).alias("last"))
    lasts = lasts.select((F.lead("part").over(Window.orderBy("part"))).alias("part"), F.struct("last.d", "last.place", "last.top").alias("edge"))
    pairs = parts.withColumn("lagged", F.lag(one).over(order)).join(F.broadcast(lasts.where("part is not null")), "part", "left").withColumn("other", F.coalesce("lagged", "edge"))
    # neighbours share fewer than 2**(k + 1) lines if one of them was settled after round k
    pairs = cut(pairs.select("rank", "d", "place", F.col("other.d").alias("d2"), F.col("other.place").alias("place2"), F.least("top", "other.top").alias("top")))
    drop(parts)
    shared = None
    for k in reversed(range(len(rounds))):
        begin = pairs.where((F.col("d2").isNotNull()) & (F.col("top") == k)).select("d", "place", "d2", "place2", F.lit(0).alias("lines"))
        begin = begin if shared is None else begin.unionByName(shared)
        ranks = rounds[k].select("d", F.explode(F.filter(F.arrays_zip("places", "ranks", "live"), lambda s: s["live"])).alias("s"))
        ranks = [ranks.select(F.col("d").alias(f"at{j}"), F.col("s.places").alias(f"on{j}"), F.col("s.ranks").alias(f"r{j}")) for j in (1, 2)]
        here = begin.join(ranks[0], (F.col("d") == F.col("at1")) & (F.col("place") + F.col("lines") == F.col("on1")), "left").drop("at1", "on1")
        here = here.join(ranks[1], (F.col("d2") == F.col("at2")) & (F.col("place2") + F.col("lines") == F.col("on2")), "left")
        held, shared = shared, cut(here.select("d", "place", "d2", "place2", (F.col("lines") + F.when(F.col("r1") == F.col("r2"), F.lit(1 << k)).otherwise(F.lit(0))).alias("lines")))
        if held is not None:
            drop(held)
    if shared is None:  # no line is repeated
        return pairs.select("d", "place", "rank", F.lit(0).alias("up"), F.lit(0).alias("down"))
    # both neighbours' lengths meet at a suffix as a union, not as two joins
    ends = shared.select(F.col("d"), F.col("place"), F.col("lines").alias("up"), F.lit(None).cast("int").alias("down"), F.lit(None).cast("bigint").alias("rank"))
    ends = ends.unionByName(shared.select(F.col("d2").alias("d"), F.col("place2").alias("place"), F.lit(None).cast("int").alias("up"), F.col("lines").alias("down"), F.lit(None).cast("bigint").alias("rank")))
    ends = ends.unionByName(pairs.select("d", "place", F.lit(None).cast("int").alias("up"), F.lit(None).cast("int").alias("down"), "rank"))
    zero = lambda c: F.coalesce(F.max(c), F.lit(0)).alias(c)
    array = cut(ends.groupBy("d", "place").agg(F.max("rank").alias("rank"), zero("up"), zero("down")))
    drop(shared)
    drop(pairs)
    return array


def repeated_runs(array: DataFrame) -> DataFrame:
    """(d, place, lines): the maximal repeated runs, those that no longer one of the same document contains."""
    longest = array.select("d", "place", F.greatest("up", "down").alias("lines"))
    reach = F.max(F.col("place") + F.col("lines")).over(Window.partitionBy("d").orderBy("place").rowsBetween(Window.unboundedPreceding, -1))
    return longest.withColumn("reach", reach).where((F.col("lines") > 0) & (F.col("reach").isNull() | (F.col("place") + F.col("lines") > F.col("reach")))).drop("reach")


def later_copies(array: DataFrame, least_lines: int) -> DataFrame:
    """(d, gone): per document the places, among its non-blank lines, of lines to delete."""
    held = array.withColumn("begins", (F.col("up") < least_lines).cast("int")).where((F.col("up") >= least_lines) | (F.col("down") >= least_lines))
    numbered = running(held, ["rank", "d", "place"], "begins").select("d", "place", (F.col("before") + F.col("begins")).alias("interval"))
    place = F.struct("d", "place")
    firsts = numbered.groupBy("interval").agg(F.min(place).alias("first"))
    later = numbered.join(firsts, "interval").where(place != F.col("first"))
    gone = later.select("d", F.explode(F.sequence(F.col("place"), F.col("place") + (least_lines - 1))).alias("line"))
    return gone.groupBy("d").agg(F.collect_set("line").alias("gone"))


def dedup_lines(docs: DataFrame, least_lines: int = LEAST_LINES) -> DataFrame:
    """All rows and columns of ``docs``, ``text`` without later copies, n_lines_removed, and longest_run: the lines of the longest run shared with another place."""
    numbered = line_ids(docs.select("doc_id", "text"))
    array = suffix_array(numbered)
    longest = array.groupBy("d").agg(F.max(F.greatest("up", "down")).alias("longest"))
    found = longest.join(later_copies(array, least_lines), "d", "left").join(numbered.select("d", "doc_id", "mark"), "d")
    found = cut(found.select(F.col("doc_id").alias(_ + "id"), F.col("mark").alias(_ + "mark"), F.col("gone").alias(_ + "gone"), F.col("longest").alias(_ + "longest")))
    drop(array)
    drop(numbered)
    joined = docs.join(found, docs["doc_id"].eqNullSafe(found[_ + "id"]) & (mark_of(docs["text"]) == found[_ + "mark"]), "left")

    def rebuild(lines: Column) -> Column:
        every = F.sequence(F.lit(1), F.size(lines))
        full = F.filter(every, lambda i: F.element_at(lines, i).rlike(FULL))
        lost = F.element_at(F.transform(F.array(full), lambda f: F.transform(found[_ + "gone"], lambda g: F.get(f, g))), 1)
        return F.array_join(F.transform(F.array_except(every, lost), lambda i: F.element_at(lines, i)), "\n")

    untouched = found[_ + "gone"].isNull()
    text = F.when(untouched, docs["text"]).otherwise(F.element_at(F.transform(F.array(F.split(docs["text"], "\n", -1)), rebuild), 1))
    removed = F.when(untouched, F.lit(0)).otherwise(F.size(found[_ + "gone"]))
    return joined.select(*[text.alias("text") if c == "text" else docs[c] for c in docs.columns], removed.alias("n_lines_removed"), F.coalesce(found[_ + "longest"], F.lit(0)).alias("longest_run"))


def op7_dedup_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_lines(docs)
