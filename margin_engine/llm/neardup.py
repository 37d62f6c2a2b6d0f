"""Near-duplicate documents by MinHash with tensored banding and exact checks.

Two small collections of band keys are computed, ``BANDS`` keys of ``ROWS`` minhashes
each; a table's key is a pair (key of the first collection, key of the second), so
``BANDS ** 2`` tables need only ``2 * BANDS * ROWS`` minhashes. Two texts are candidates
if they share a key in each collection. At a similarity of 0.8 a pair is missed with
probability ``1 - (1 - (1 - 0.8**ROWS) ** BANDS) ** 2``, below 4e-4 with the values here.

The flow keeps every step linear in the rows of a key:

1. texts with equal shingle sets collapse to their least doc_id;
2. band keys that only one set has are dropped before any table is formed, so a
   text without look-alikes has no table rows;
3. in four turns, each set meets one set only: of the heads of its band keys, outside
   its component, the most alike. The sizes and a
   parity sketch discard hopeless pairs, the full sets decide the rest, and the confirmed
   links are joined to components, so a large group of near copies costs a pair per
   member and turn. A parity sketch has a bit for each of ``64 * PARITY`` cells, whether
   an odd number of shingles fall there; two sets differ in no fewer shingles than their
   sketches differ in bits, so what it discards below saturation is surely no link;
4. keys whose members are all in one component are dropped, and tables are formed
   from what is left. Per table key, every set outside the key's largest component meets
   all sets of the key in other components. So no link between candidates is lost.

Edge cases: null texts and texts without words have an empty set and are linked with
nothing; shorter texts have their whole word sequence as one shingle; rows that
share a doc_id are one document with the links of all its rows, and one that has
no doc_id is kept and linked with nothing (component_id null); an empty table gives
an empty result; other columns are dropped by the query and kept by ``one_of_each``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm import textkit as tk
from margin_engine.llm.components import components
from margin_engine.llm.shared import cut, small, table
from margin_engine.llm.training import arrow_map

BANDS, ROWS = 12, 3
PERCENT = 80
#: Words of a set's parity sketch.
PARITY = 16
ODD = [f"odd_{w}" for w in range(PARITY)]
#: Turns in which each set meets one other set before tables are formed.
TURNS = 4
#: Ids of candidate documents are broadcast up to this many (8 bytes each), else joined by shuffle.
MOST_IDS = 500_000


def _minhash(hashes: np.ndarray, bounds: np.ndarray, k: int) -> np.ndarray:
    """k minhashes per document (columns), each the least of a mixed shingle hash; documents without shingles get 0."""
    out = np.empty((len(bounds) - 1, k), dtype=np.uint64)
    for j in range(k):
        salted = tk.mix(hashes ^ np.uint64((j + 1) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF))
        out[:, j] = tk.per_span(salted, bounds, np.minimum)
    return out


def described(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, n, set_a, set_b, keys): a document's set size, set hash and band keys."""
    n_keys = 2 * BANDS

    def body(data, offsets):
        words = tk.Words(tk.lowered(data), offsets, tk.separators())
        hashes, bounds = tk.shingles(words, width)
        low = _minhash(hashes, bounds, n_keys * ROWS)
        keys = low[:, 0::ROWS].copy()
        for r in range(1, ROWS):
            keys = tk.mix(keys * np.uint64(0x9E3779B97F4A7C15) + low[:, r::ROWS])
        keys = tk.mix(keys + np.arange(n_keys, dtype=np.uint64))
        n = np.diff(bounds)
        sums = tk.per_span(hashes, bounds)
        other = tk.per_span(tk.mix(hashes), bounds)
        signed = lambda a: pa.array(a.astype(np.uint64).view(np.int64))
        flat = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1, dtype=np.int32) * n_keys), signed(keys.ravel()))
        return {"n": n.astype(np.int64), "set_a": signed(sums), "set_b": signed(other), "keys": flat}

    return arrow_map(docs, "text", ["doc_id"], "doc_id bigint, n bigint, set_a bigint, set_b bigint, keys array<bigint>", body)


def shingle_sets(docs: DataFrame, ids: DataFrame, width: int) -> DataFrame:
    """(doc_id, items, odd_0 …): the full shingle sets of the documents in ``ids`` and their parity sketches."""
    def body(data, offsets):
        hashes, bounds = tk.shingles(tk.Words(tk.lowered(data), offsets, tk.separators()), width)
        made = {"items": pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(hashes.view(np.int64)))}
        cell = tk.mix(hashes) % np.uint64(64 * PARITY)
        bit, word = np.uint64(1) << (cell & np.uint64(63)), cell >> np.uint64(6)
        for w, name in enumerate(ODD):
            made[name] = tk.per_span(np.where(word == w, bit, np.uint64(0)), bounds, np.bitwise_xor).view(np.int64)
        return made

    wanted = docs.select("doc_id", "text").join(small(ids, MOST_IDS), "doc_id", "left_semi")
    return arrow_map(wanted, "text", ["doc_id"], ", ".join(["doc_id bigint", "items array<bigint>", *(f"{name} bigint" for name in ODD)]), body)


def _differing(a: str, b: str, fields: tuple[str, ...] | list[str]) -> Column:
    """Bits of the given words in which two sets differ."""
    return sum((F.bit_count(F.col(f"{a}.{c}").bitwiseXOR(F.col(f"{b}.{c}"))) for c in fields), F.lit(0))


def _alike(a: str, b: str) -> Column:
    """Whether two sets (structs of id, n and parity sketch) may reach the similarity.

    At the similarity two sets differ in at most ``most`` shingles. Their sketches then differ in at
    most as many bits, and where many shingles share a cell, in at most five standard deviations
    above the expected number.
    """
    n, m = F.col(f"{a}.n"), F.col(f"{b}.n")
    cells, most = 64 * PARITY, (n + m) * (100 - PERCENT) / (100 + PERCENT)
    expected = (F.lit(1.0) - F.exp(most * (-2 / cells))) * (cells / 2)
    spread = F.sqrt((F.lit(1.0) - F.exp(most * (-4 / cells))) * (cells / 4))
    sizes = F.least(n, m) * 100 >= F.greatest(n, m) * PERCENT
    return sizes & (_differing(a, b, ODD) <= F.least(most, expected + spread * 5))


def confirmed(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) whose full sets share enough: 100 * intersection >= PERCENT * union.

    Both sets travel to the pair; the count itself is a merge of two sorted arrays.
    """
    left = sets.select(F.col("doc_id").alias("a"), F.col("items").alias("x"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("items").alias("y"))
    both = pairs.join(right, "b").join(left, "a")

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in batches:
            x, y = t.column("x"), t.column("y")
            xv, yv = np.asarray(x.values), np.asarray(y.values)
            xo, yo = np.asarray(x.offsets), np.asarray(y.offsets)
            keep = np.zeros(len(t), dtype=bool)
            for i in range(len(t)):
                p, q = xv[xo[i] : xo[i + 1]], yv[yo[i] : yo[i + 1]]
                shared = len(np.intersect1d(p, q, assume_unique=True))
                keep[i] = 100 * shared >= PERCENT * (len(p) + len(q) - shared)
            yield pa.RecordBatch.from_arrays([t.column("a"), t.column("b")], names=["a", "b"]).filter(pa.array(keep))

    return both.select("a", "b", "x", "y").mapInArrow(check, "a bigint, b bigint")


def _shared_keys(reps: DataFrame) -> DataFrame:
    """(id, band, key): sets by band key, for keys that several sets have; only sets with such keys in both collections."""
    bands = reps.select("id", F.posexplode("keys").alias("band", "key"))
    shared = bands.groupBy("band", "key").count().where("count > 1").select("band", "key")
    live = cut(bands.join(shared, ["band", "key"], "left_semi").select("id", "band", "key"))
    both = live.groupBy("id").agg(F.min("band").alias("low"), F.max("band").alias("high")).where((F.col("low") < BANDS) & (F.col("high") >= BANDS)).select("id")
    return cut(live.join(both, "id", "left_semi").select("id", "band", "key"))


def _sketched(live: DataFrame, reps: DataFrame, sets: DataFrame) -> DataFrame:
    """(band, key, one): ``live`` with what ``_alike`` looks at."""
    facts = reps.select("id", "n").join(sets.select(F.col("doc_id").alias("id"), *ODD), "id")
    return cut(live.join(facts.select("id", F.struct("id", "n", *ODD).alias("one")), "id").select("band", "key", "one"))


def _placed(live: DataFrame, labels: DataFrame) -> DataFrame:
    """``live`` with every set's component, without the keys whose sets are all in one."""
    named = live.withColumn("id", F.col("one.id")).join(labels.withColumnRenamed("node", "id"), "id", "left")
    named = named.select("band", "key", "one", F.coalesce("component", "id").alias("component"))
    split = named.groupBy("band", "key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("band", "key")
    return named.join(split, ["band", "key"], "left_semi")


def _meetings(placed: DataFrame, turn: int) -> DataFrame:
    """(a, b): each set b with the most alike head a, in another component, of its band keys.

    A turn looks at a quarter of the bands, and every key's head is the first of its
    sets in an order of the turn's own, so later turns offer other heads.
    """
    part = placed.where(F.col("band") % TURNS == turn)
    head = F.min_by(F.struct("one", "component"), F.struct(F.xxhash64(F.lit(turn), "one.id"), "one.id"))
    heads = part.groupBy("band", "key").agg(head.alias("head")).select("band", "key", F.col("head.one").alias("head"), F.col("head.component").alias("of_head"))
    met = part.join(heads, ["band", "key"]).where((F.col("component") != F.col("of_head")) & _alike("one", "head"))
    best = F.min_by("head.id", F.struct(_differing("one", "head", ODD) / (F.col("one.n") + F.col("head.n")), F.col("head.id")))
    return met.groupBy(F.col("one.id").alias("b")).agg(best.alias("a")).select("a", "b")


def _table_meetings(placed: DataFrame) -> DataFrame:
    """(a, b) of all alike sets that share a key in each collection and are in different components.

    A pair is made in one table only, that of the least keys it shares in each collection.
    """
    live = placed.groupBy("one.id", "component").agg(F.first("one").alias("one"), F.collect_list(F.struct("band", "key")).alias("live"))
    first, second = F.filter("live", lambda e: e["band"] < BANDS), F.filter("live", lambda e: e["band"] >= BANDS)
    live = live.select("one", "component", F.transform(first, lambda e: e["key"]).alias("first"), F.transform(second, lambda e: e["key"]).alias("second"))
    rows = cut(live.select("one", "component", "first", "second", F.explode("first").alias("t1")).select("*", F.explode("second").alias("t2")))
    sizes = rows.groupBy("t1", "t2", "component").agg(F.count(F.lit(1)).alias("size"))
    split = sizes.groupBy("t1", "t2").agg(F.max_by("component", F.struct("size", "component")).alias("major"), F.count(F.lit(1)).alias("parts")).where("parts > 1").drop("parts")
    apart = rows.join(split, ["t1", "t2"])
    minor = apart.where("component <> major").select("t1", "t2", F.col("one").alias("p"), F.col("component").alias("of_p"), F.col("first").alias("first_p"), F.col("second").alias("second_p"))
    other = rows.select("t1", "t2", F.col("one").alias("q"), F.col("component").alias("of_q"), F.col("first").alias("first_q"), F.col("second").alias("second_q"))
    keys = (minor["t1"] == other["t1"]) & (minor["t2"] == other["t2"])
    least = lambda at: F.array_min(F.array_intersect(f"{at}_p", f"{at}_q"))
    once = (least("first") == minor["t1"]) & (least("second") == minor["t2"])
    met = minor.join(other, keys & (F.col("of_p") != F.col("of_q")) & _alike("p", "q") & once)
    return met.select(F.least("p.id", "q.id").alias("a"), F.greatest("p.id", "q.id").alias("b")).distinct()


def links(docs: DataFrame, width: int) -> tuple[DataFrame, DataFrame]:
    """(described documents, components of the linked doc_ids)."""
    every = cut(described(docs, width))
    full = every.where("n > 0 and doc_id is not null")
    named = full.groupBy("n", "set_a", "set_b").agg(F.min("doc_id").alias("id"))
    members = cut(full.join(named, ["n", "set_a", "set_b"]).select("doc_id", "id", "n", "keys"))
    copies = members.where("doc_id <> id").select(F.col("doc_id").alias("a"), F.col("id").alias("b"))
    reps = members.where("doc_id = id").select("id", "n", "keys")
    keys = _shared_keys(reps)
    sets = cut(shingle_sets(docs, cut(keys.select(F.col("id").alias("doc_id")).distinct()), width))
    live = _sketched(keys, reps, sets)
    labels = live.sparkSession.createDataFrame([], "node bigint, component bigint")
    found = tried = None
    for turn in range(TURNS):
        pairs = cut(_meetings(_placed(live, labels), turn))
        links_ = cut(confirmed(pairs, sets))
        found, tried = (links_, pairs) if found is None else (found.unionByName(links_), tried.unionByName(pairs))
        labels = components(found)
    rest = cut(_table_meetings(cut(_placed(live, labels))).join(tried.distinct(), ["a", "b"], "left_anti"))
    tables = confirmed(rest, sets)
    return every, components(found.unionByName(tables).unionByName(copies))


def near_duplicates(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row."""
    every, labels = links(docs, width)
    out = every.join(labels.select(F.col("node").alias("doc_id"), "component"), "doc_id", "left")
    alone = F.col("n") == 0
    component: Column = F.when(alone, F.col("doc_id")).otherwise(F.coalesce("component", "doc_id"))
    return out.select(
        "doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"),
        (F.col("doc_id").isNull() | (component == F.col("doc_id"))).alias("kept"),
    )


def one_of_each(docs: DataFrame, width: int = 5) -> DataFrame:
    """The rows of ``docs`` without those that another document of their group stands for."""
    gone = near_duplicates(docs, width).where("not kept").select(F.col("doc_id").alias("nd_gone")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["nd_gone"], "left_anti")


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), 4)
