"""Toxicity scores: FTRL-proximal logistic regression over hashed word n-grams.

A document's features are the presence of its lower-cased words, word pairs and
pairs with one word between (skip-grams), hashed into ``1 << BITS`` places. Every
coordinate has its own learning rate, and the L1 term keeps a coordinate at exactly
zero until its accumulated gradient exceeds it, so the finished model is the
short list of non-zero weights; that list is what is shipped to the workers, and
its length is bounded by the table of hashed places.

Training is sequential over at most ``TRAIN_ROWS`` labelled documents and runs in one
task; scoring is vectorised over all texts. Labels, language, source and doc_id never
enter a score.

Edge cases: a null or empty text has the score of the intercept alone, which
is held below one half; without labels of both kinds every score is the prior;
very long texts are scored whole; repeated rows are scored alike; an empty
table gives an empty result; a row without doc_id is not held out and never trains; other columns are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm import textkit as tk
from margin_engine.llm.shared import table
from margin_engine.llm.training import arrow_map, fold, grouped, labelled_sample

BITS = 20
#: Bytes of a word's beginning that are features too: inflected forms of one insult share them.
BEGINNINGS = (4, 6)
#: FTRL-proximal: rate scale, rate smoothing, L1, L2, passes over the sample.
ALPHA, BETA, L1, L2, PASSES = 1.0, 1.0, 6.0, 0.1, 3


def hashed_features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place, document) of every word, word pair and skip-gram occurrence."""
    flags = tk.separators(letters_only=True)
    words = tk.Words(tk.lowered(data), offsets, flags)
    docs, h = grouped(words.counts), words.hashes
    found = [(h, docs)]
    for k, length in enumerate(BEGINNINGS):
        longer = words.ends - words.starts > length
        at = words.starts[longer]
        found.append((tk.mix(tk.span_hashes(tk.lowered(data), at, at + length) + np.uint64(k + 1)), docs[longer]))
    for gap, salt in ((1, 0x2545F4914F6CDD1D), (2, 0xDA942042E4DD58B5)):
        same = docs[gap:] == docs[:-gap] if len(docs) > gap else np.zeros(0, bool)
        pair = tk.mix(h[:-gap][same] * np.uint64(salt) + h[gap:][same]) if len(same) else h[:0]
        found.append((pair, docs[:-gap][same] if len(same) else docs[:0]))
    places = np.concatenate([(f >> np.uint64(64 - BITS)).astype(np.int64) for f, _ in found])
    return places, np.concatenate([d for _, d in found])


def _presence(places: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    both = np.unique(docs.astype(np.int64) << BITS | places)
    return both & ((1 << BITS) - 1), both >> BITS


class Ftrl:
    """Per-coordinate state of the learner: z and n, plus an unpenalised intercept."""

    def __init__(self, size: int):
        self.z, self.n = np.zeros(size + 1), np.zeros(size + 1)
        self.bias = size

    def weights(self, at: np.ndarray) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        l1 = np.where(at == self.bias, 0.0, L1)
        return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((BETA + np.sqrt(n)) / ALPHA + L2))

    def learn(self, at: np.ndarray, y: float) -> None:
        w = self.weights(at)
        g = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35))) - y
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / ALPHA * w
        self.n[at] = n + g * g


def train(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, np.ndarray, float]:
    """(places, weights, intercept) with non-zero weights only."""
    sample = labelled_sample(docs, labels, "toxic")

    def places_of(data, offsets):
        places, at = _presence(*hashed_features(data, offsets))
        bounds = np.searchsorted(at, np.arange(len(offsets)))
        return {"f": pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(places, pa.int32()))}

    encoded = arrow_map(sample, "text", ["doc_id", "y"], "doc_id bigint, y int, f array<int>", places_of)

    def fit(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = [(d, y, np.asarray(f, np.int64)) for t in frames for d, y, f in zip(t["doc_id"], t["y"], t["f"], strict=True)]
        rows.sort(key=lambda r: (r[0] * 0x9E3779B97F4A7C15 % (1 << 64), r[0], r[1]))
        model = Ftrl(1 << BITS)
        if len({y for _, y, _ in rows}) == 2:
            for _ in range(PASSES):
                for _, y, f in rows:
                    model.learn(np.append(f, model.bias), float(y))
        w = model.weights(np.arange(len(model.z)))
        used = np.union1d(np.flatnonzero(w), [model.bias])
        yield pd.DataFrame({"place": used, "weight": w[used]})

    fitted = encoded.repartition(1).mapInPandas(fit, "place bigint, weight double").toPandas()
    inner = fitted[fitted.place < (1 << BITS)]
    bias = float(fitted.loc[fitted.place == (1 << BITS), "weight"].sum()) if len(fitted) else 0.0
    return inner.place.to_numpy(np.int64), inner.weight.to_numpy(float), min(bias, -1e-3)


def scored(docs: DataFrame, model: tuple[np.ndarray, np.ndarray, float], keep: list[str]) -> DataFrame:
    places, weights, bias = model
    def body(data, offsets):
        dense = np.zeros(1 << BITS, dtype=np.float32)
        dense[places] = weights
        at, of = hashed_features(data, offsets)
        used = np.flatnonzero(dense[at])
        at, of = _presence(at[used], of[used])
        margin = bias + np.bincount(of, dense[at].astype(float), minlength=len(offsets) - 1)
        return {"score": 1 / (1 + np.exp(-np.clip(margin, -35, 35)))}

    types = dict(docs.dtypes)
    return arrow_map(docs, "text", keep, f"{', '.join(f'`{c}` {types[c]}' for c in keep)}, score double", body)


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = scored(docs, train(docs, table(spark, sf_dir, "labels")), ["doc_id"])
    return out.select("doc_id", F.coalesce(fold(F.col("doc_id")) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
