"""Conversations in reply order, from quoted passages.

A line's quote level is the number of ``>`` signs before its text. A run of quoted lines
of one level is a passage. Passages and messages are hashed after lower-casing,
collapsing white space (also line breaks, so it does not matter where lines were wrapped) and
dropping punctuation at their ends. A passage is looked for, before the message that quotes it, in
the earliest message of its conversation whose own (unquoted) text is that passage, else has it as a
paragraph, else as a line or sentence. Only where a passage as a whole is found nowhere, its paragraphs, lines
and sentences are looked for one by one; those under ``LEAST_CHARS`` characters then link only
if two of the passage are in the same message. A message answers the latest message that
its outermost quotes come from, weak links (short pieces) last; without a quote that is found it opens
a thread of its own. A passage that starts or ends inside a sentence and was wrapped anew
is found only by its whole sentences. ``order_key`` is the path of turns from
the thread's first message, so sorting a conversation by it puts every reply below
what it answers. ``body`` is the text without quotes, ``chat`` the message as a chat line.

The earliest message per text is a minimum with partial aggregation, so a text that
many messages share meets in one row and never as pairs; paths are made by pointer
doubling over the found replies only.

Edge cases: null texts are empty messages; rows that repeat a conversation and turn share
one parent; null conv_ids or turns are returned with no links; a conversation of
any length, and one that holds most rows, is spread over tasks; turns of any size and sign are kept apart and in order;
very long messages are ordinary rows; other columns are dropped.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm.shared import cut, drop, table

QUOTE = r"^[ \t]*((?:>[ \t]?)+)"
#: A piece of a passage this short (after normalising) links nothing on its own: it would match by chance.
LEAST_CHARS = 8
PARAGRAPH = r"\n[\x20\x09-\x0D]*\n"
SENTENCE = PARAGRAPH + r"|(?<=[.!?…])[\x20\x09-\x0D]+|(?<=[。！？])"
#: White space inside a script without spaces is only where a line was wrapped.
WRAP = r"[\x20](?<=[\p{IsHan}\p{IsHiragana}\p{IsKatakana}。、！？][\x20])(?=[\p{IsHan}\p{IsHiragana}\p{IsKatakana}。、！？])"


def once(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with the value worked out once, however often it stands in it (inside lambdas nothing else shares work)."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def normalised(text: Column) -> Column:
    plain = F.trim(F.regexp_replace(F.regexp_replace(F.lower(text), r"[\x20\x09-\x0D]+", " "), WRAP, ""))
    bare = lambda p: F.regexp_replace(p, r"^[^\p{L}\p{N}]+|[^\p{L}\p{N}]+$", "")
    return once(plain, lambda p: once(bare(p), lambda b: F.when(b == "", p).otherwise(b)))


def hashed(text: Column) -> Column:
    """Null for a text without characters."""
    return once(normalised(text), lambda n: F.when(n != "", F.xxhash64(n)))


def parsed(messages: DataFrame) -> DataFrame:
    """(conv_id, turn, role, lines): lines as structs of level and text."""

    def read(line: Column) -> Column:
        quoted = lambda n: F.when(n > 0, F.regexp_replace(line, QUOTE, "")).otherwise(line)
        level = once(F.regexp_extract(line, QUOTE, 1), lambda marks: F.length(marks) - F.length(F.replace(marks, F.lit(">"), F.lit(""))))
        return once(level, lambda n: F.struct(n.alias("level"), quoted(n).alias("text")))

    return messages.select("conv_id", "turn", "role", F.transform(F.split(F.coalesce("text", F.lit("")), "\r?\n", -1), read).alias("lines"))


def runs(lines: Column) -> Column:
    """Runs of lines of one level, as structs of level and text."""

    def joined(line: Column, i: Column) -> Column:
        text = F.translate(line["text"], "\x01\x02", "  ")
        again = line["level"] == F.get(lines, i - 1)["level"]
        return F.when(again, F.concat(F.lit("\n"), text)).otherwise(F.concat(F.lit("\x01"), line["level"].cast("string"), F.lit("\x02"), text))

    parts = F.filter(F.split(F.array_join(F.transform(lines, joined), ""), "\x01", -1), lambda r: r != "")
    return F.transform(parts, lambda r: F.struct(F.substring_index(r, "\x02", 1).cast("int").alias("level"), F.substring_index(r, "\x02", -1).alias("text")))


def pieces(text: Column) -> Column:
    """The paragraphs, lines and sentences of a run."""
    return F.array_distinct(F.concat(F.split(text, PARAGRAPH, -1), F.split(text, "\n", -1), F.split(text, SENTENCE, -1)))


def reply_links(messages: DataFrame) -> DataFrame:
    """(conv_id, turn, answers): the turn that each quoting message answers."""
    held = messages.where("conv_id is not null and turn is not null").select("conv_id", "turn", runs(F.col("lines")).alias("runs"))
    said = F.filter("runs", lambda r: r["level"] == 0)
    # Kinds: 0 the whole message, 1 a run or paragraph, 2 a line or sentence. A text counts with its least kind.
    own = held.select("conv_id", "turn", F.transform(said, lambda r: r["text"]).alias("said"))
    # a piece that is the whole of a larger one isn't hashed again
    own = own.select("conv_id", "turn", F.array(F.array_join("said", "\n")).alias("t0"), F.array_union("said", F.flatten(F.transform("said", lambda r: F.split(r, PARAGRAPH, -1)))).alias("t1"), F.flatten(F.transform("said", pieces)).alias("t2"))
    own = own.select("conv_id", "turn", "t0", F.array_except("t1", "t0").alias("t1"), F.array_except(F.array_except("t2", "t1"), "t0").alias("t2"))
    own = own.select("conv_id", "turn", *[F.transform(f"t{k}", hashed).alias(f"k{k}") for k in range(3)])
    own = own.select("conv_id", "turn", "k0", F.array_except("k1", "k0").alias("k1"), F.array_except(F.array_except("k2", "k1"), "k0").alias("k2"))
    kinds = [F.transform(f"k{k}", lambda h, k=k: F.struct(F.lit(k).alias("kind"), h.alias("hash"))) for k in range(3)]
    own = own.select("conv_id", "turn", F.explode(F.concat(*kinds)).alias("unit")).where("unit.hash is not null")
    first = [F.min(F.when(F.col("unit.kind") == k, F.col("turn"))).alias(f"said{k}") for k in range(3)]
    own = own.groupBy("conv_id", F.col("unit.hash").alias("hash")).agg(*first)

    quoting = messages.where("conv_id is not null and turn is not null and exists(lines, l -> l.level > 0)").select("conv_id", "turn", runs(F.col("lines")).alias("runs"))
    quoted = quoting.select("conv_id", "turn", F.posexplode("runs").alias("run", "of")).where("of.level > 0")
    piece = lambda p: once(normalised(p), lambda n: F.struct(F.when(n != "", F.xxhash64(n)).alias("hash"), F.lit(False).alias("full"), (F.length(n) < LEAST_CHARS).alias("short")))
    full = F.struct(hashed(F.col("of.text")).alias("hash"), F.lit(True).alias("full"), F.lit(False).alias("short"))
    quoted = quoted.select("conv_id", "turn", "run", "of.level", F.explode(F.concat(F.array(full), F.transform(pieces(F.col("of.text")), piece))).alias("unit"))
    quoted = quoted.select("conv_id", "turn", "run", "level", "unit.*").where("hash is not null").distinct()

    earlier = [F.when(F.col(f"said{k}") < F.col("turn"), F.col(f"said{k}")) for k in range(3)]
    found = quoted.join(own, ["conv_id", "hash"]).withColumn("said", F.coalesce(*earlier)).where("said is not null")
    tier = F.when(F.col("short"), 4).when(~F.col("full"), 3).when(earlier[0].isNotNull(), 0).when(earlier[1].isNotNull(), 1).otherwise(2)
    found = found.withColumn("tier", tier).groupBy("conv_id", "turn", "run", "level", "tier", "said").agg(F.countDistinct("hash").alias("n")).where("tier < 4 or n > 1")
    best = found.groupBy("conv_id", "turn", "run", "level").agg(F.max(F.struct(-F.col("tier"), F.col("n") * (F.col("tier") == 4).cast("int"), F.col("said"), F.col("tier"))).alias("best"))
    nearest = F.struct(-F.col("level"), F.col("best.tier") < 4, F.col("best.said"))
    return best.groupBy("conv_id", "turn").agg(F.max_by("best.said", nearest).alias("answers"))


def turn_key(turn: Column) -> Column:
    """16 hex digits that sort as the turns do, whatever their size and sign."""
    return F.lpad(F.hex(turn.cast("bigint").bitwiseXOR(F.lit(-(1 << 63)))), 16, "0")


def thread_paths(links: DataFrame) -> DataFrame:
    """(conv_id, turn, root, path, depth): each linked message's chain of turns below its root.

    A round joins every chain to the chain of its head, so chains double; a chain is
    done when its head answers nothing. Turns fall along a chain, so there are no cycles.
    """
    chains = cut(links.select("conv_id", "turn", F.col("answers").alias("head"), turn_key(F.col("turn")).alias("path"), F.lit(1).alias("depth"), F.lit(False).alias("done")))
    while not chains.where("not done").isEmpty():
        held = chains
        up = chains.select(F.col("conv_id"), F.col("turn").alias("head"), F.col("head").alias("above"), F.col("path").alias("above_path"), F.col("depth").alias("above_depth"), F.col("done").alias("above_done"))
        step = chains.join(up, ["conv_id", "head"], "left")
        linked = F.col("above").isNotNull()
        chains = cut(
            step.select(
                "conv_id", "turn", F.coalesce("above", "head").alias("head"), F.when(linked, F.concat_ws("/", "above_path", "path")).otherwise(F.col("path")).alias("path"),
                F.when(linked, F.col("depth") + F.col("above_depth")).otherwise(F.col("depth")).alias("depth"), (F.col("done") | ~linked | F.coalesce("above_done", F.lit(False))).alias("done"),
            )
        )
        drop(held)
    return chains.select("conv_id", "turn", F.col("head").alias("root"), F.concat_ws("/", turn_key(F.col("head")), "path").alias("path"), "depth")


def threads(messages: DataFrame) -> DataFrame:
    """One row per message: conv_id, turn, role, answers, root, depth, order_key, n_quoted, body, chat."""
    held = parsed(messages.select("conv_id", "turn", "role", "text"))
    links = cut(reply_links(held))
    paths = thread_paths(links).join(links, ["conv_id", "turn"])
    out = held.join(paths, ["conv_id", "turn"], "left")
    body = F.trim(F.array_join(F.transform(F.filter("lines", lambda e: e["level"] == 0), lambda e: e["text"]), "\n"), F.lit(" \t\n\r"))
    out = out.select(
        "conv_id", "turn", "role", "answers", F.coalesce("root", "turn").alias("root"), F.coalesce("depth", F.lit(0)).alias("depth"), F.coalesce("path", turn_key(F.col("turn"))).alias("order_key"),
        F.size(F.filter("lines", lambda e: e["level"] > 0)).alias("n_quoted"), body.alias("body"),
    )
    return out.withColumn("chat", F.concat(F.lit("<|"), F.coalesce("role", F.lit("user")), F.lit("|>\n"), F.col("body"), F.lit("\n")))


def op6_quote_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return threads(table(spark, sf_dir, "conversations"))
