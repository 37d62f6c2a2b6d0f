"""Quality rules: document statistics and gradient-boosted trees over them.

The trees are trained on at most ``TRAIN_ROWS`` labelled documents (in one task, so
the driver sees the finished arrays only) with Newton steps on the logistic loss
over binned statistics. Splits on chosen statistics must keep the score
monotone: more repetition or more symbols never raise it. A model is five flat
arrays over all nodes, and scoring is one vectorised walk per tree.

Edge cases: a null text has no words and fails the base rules; empty and
very long texts are ordinary rows; repeated rows are scored alike; without
labelled rows of both kinds the trees' verdict is "keep" and only the base rules
reject; an empty table gives an empty result; other columns are dropped by the
query and kept by ``filter_documents``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm import textkit as tk
from margin_engine.llm.shared import table
from margin_engine.llm.training import arrow_map, grouped, labelled_sample

#: The characters that count as symbols.
SYMBOLS = b"#*$%&|<>"
LEAST_WORDS, MOST_REPEATED = 10, 20
BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
#: Statistics the trees see, each with the direction in which the score may move (0: free).
FEATURES = {
    "log_words": 0, "mean_word": 0, "symbol_share": -1, "dup_line_share": -1, "repeat_share": -1,
    "upper_share": -1, "digit_share": -1, "letter_share": 1, "distinct_share": 1, "stop_share": 0, "mean_line_words": 0, "long_word_share": -1,
}


def base_counts(data: np.ndarray, offsets: np.ndarray) -> tuple[dict[str, np.ndarray], tk.Words]:
    """The exact base counts of a run of documents."""
    n_docs = len(offsets) - 1
    words = tk.Words(data, offsets, tk.separators())
    lead = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    symbol = np.zeros(256, dtype=bool)
    symbol[list(SYMBOLS)] = True
    symbols = np.concatenate([[0], np.cumsum(symbol[data])])
    chars = (lead[words.ends] - lead[words.starts]).astype(np.int64)
    # lines: runs between line feeds; only those with a word count
    lines_start, lines_end = tk.spans(data != 10, offsets)
    has = np.searchsorted(words.starts, lines_start) < np.searchsorted(words.starts, lines_end)
    lines_start, lines_end = lines_start[has], lines_end[has]
    line_docs = np.searchsorted(offsets, lines_start, side="right") - 1
    line_hash = tk.span_hashes(data, lines_start, lines_end)
    order = np.lexsort((line_hash, line_docs))
    same = (line_hash[order][1:] == line_hash[order][:-1]) & (line_docs[order][1:] == line_docs[order][:-1])
    dup_lines = np.bincount(line_docs[order][1:][same], minlength=n_docs)
    # windows of five words that occur twice or more in their document
    hashes, at = tk.windows(words.hashes, words.firsts, 5)
    word_docs = grouped(words.counts)
    keyed = tk.mix(hashes + word_docs[at].astype(np.uint64) * np.uint64(0xD1342543DE82EF95)) if len(at) else hashes
    order = np.argsort(keyed)
    equal = np.zeros(len(keyed) + 1, dtype=bool)
    equal[1:-1] = keyed[order][1:] == keyed[order][:-1]
    twice = at[order[equal[1:] | equal[:-1]]] if len(keyed) else at
    size = len(words.hashes) + 1
    covered = np.cumsum(np.bincount(twice, minlength=size) - np.bincount(twice + 5, minlength=size))[:-1] > 0
    repeat = np.bincount(word_docs[covered], minlength=n_docs)
    out = {
        "n_words": words.counts.astype(np.int64), "word_chars": tk.per_span(chars, words.firsts),
        "n_symbols": (symbols[offsets[1:]] - symbols[offsets[:-1]]).astype(np.int64), "n_dup_lines": dup_lines.astype(np.int64), "n_repeat_words": repeat.astype(np.int64),
    }
    out["_lines"] = np.bincount(line_docs, minlength=n_docs)
    return out, words


def base_failed(n_words, n_repeat):
    return (n_words < LEAST_WORDS) | (100 * n_repeat > MOST_REPEATED * n_words)


def _share_of(mask: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(mask)])
    return (total[offsets[1:]] - total[offsets[:-1]]) / np.maximum(1, np.diff(offsets))


def features(data: np.ndarray, offsets: np.ndarray, counts: dict[str, np.ndarray], words: tk.Words) -> np.ndarray:
    """One row of statistics per document, in the order of FEATURES."""
    n = np.maximum(1, counts["n_words"])
    docs, lens = grouped(words.counts), words.ends - words.starts
    order = np.lexsort((words.hashes, docs))
    fresh = np.ones(len(order), dtype=bool)
    fresh[1:] = (words.hashes[order][1:] != words.hashes[order][:-1]) | (docs[order][1:] != docs[order][:-1])
    distinct = np.bincount(docs[order][fresh], minlength=len(n))
    letters = ((data | 32) >= 97) & ((data | 32) <= 122) | (data >= 128)
    columns = [
        np.log1p(counts["n_words"]), counts["word_chars"] / n, counts["n_symbols"] / np.maximum(1, counts["word_chars"]), counts["n_dup_lines"] / np.maximum(1, counts["_lines"]), counts["n_repeat_words"] / n,
        _share_of((data >= 65) & (data <= 90), offsets), _share_of((data >= 48) & (data <= 57), offsets), _share_of(letters, offsets),
        distinct / np.sqrt(n), np.bincount(docs[lens <= 3], minlength=len(n)) / n, np.log1p(counts["n_words"] / np.maximum(1, counts["_lines"])), np.bincount(docs[lens > 20], minlength=len(n)) / n,
    ]
    return np.column_stack(columns).astype(np.float64)


class Trees:
    """All trees' nodes in flat arrays: feature (-1: leaf), threshold, left child, right child, value; first: each tree's root."""

    def __init__(self, feature, threshold, left, right, value, roots, bias):
        self.feature, self.threshold, self.left, self.right = feature, threshold, left, right
        self.value, self.roots, self.bias = value, roots, bias

    def margin(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.bias), np.arange(len(x))
        for root in self.roots:
            node = np.full(len(x), root)
            while True:
                f = self.feature[node]
                inner = f >= 0
                if not inner.any():
                    break
                right = x[rows, np.maximum(f, 0)] > self.threshold[node]
                node = np.where(inner, np.where(right, self.right[node], self.left[node]), node)
            out += self.value[node]
        return out


def _bins(x: np.ndarray, most: int = 64) -> list[np.ndarray]:
    """Cut points per column, halfway between neighbouring distinct quantiles."""
    cuts = []
    for column in x.T:
        q = np.unique(np.quantile(column, np.linspace(0, 1, most + 1), method="nearest"))
        cuts.append((q[1:] + q[:-1]) / 2)
    return cuts


def boost(x: np.ndarray, y: np.ndarray, monotone: list[int], rounds: int = 60, depth: int = 3, rate: float = 0.15, ridge: float = 1.0, least: float = 5.0) -> Trees:
    """Newton boosting of the logistic loss.

    A split on a constrained column is taken only if its children's values stand in
    the right order, and each child's subtree stays on its side of their middle.
    """
    cuts = _bins(x)
    binned = np.column_stack([np.searchsorted(c, col, side="left") for c, col in zip(cuts, x.T, strict=True)])
    share = np.clip(y.mean(), 1e-3, 1 - 1e-3)
    bias = float(np.log(share / (1 - share)))
    score = np.full(len(y), bias)
    nodes: dict[str, list] = {k: [] for k in ("feature", "threshold", "left", "right", "value")}
    roots = []

    def grow(rows: np.ndarray, g: np.ndarray, h: np.ndarray, level: int, low: float, high: float) -> int:
        me = len(nodes["feature"])
        for k, v in (("feature", -1), ("threshold", 0.0), ("left", me), ("right", me)):
            nodes[k].append(v)
        gs, hs = g[rows].sum(), h[rows].sum()
        value = float(np.clip(-gs / (hs + ridge), low, high))
        nodes["value"].append(value * rate)
        best = (1e-6, None)
        if level < depth and len(rows) > 1:
            for f, c in enumerate(cuts):
                if not len(c):
                    continue
                b = binned[rows, f]
                gl, hl = np.cumsum(np.bincount(b, g[rows], len(c) + 1))[:-1], np.cumsum(np.bincount(b, h[rows], len(c) + 1))[:-1]
                gr, hr = gs - gl, hs - hl
                vl, vr = np.clip(-gl / (hl + ridge), low, high), np.clip(-gr / (hr + ridge), low, high)
                gain = gl**2 / (hl + ridge) + gr**2 / (hr + ridge) - gs**2 / (hs + ridge)
                ok = (hl * 4 >= least) & (hr * 4 >= least) & (monotone[f] * (vr - vl) >= 0)
                gain = np.where(ok, gain, -1.0)
                k = int(np.argmax(gain))
                if gain[k] > best[0]:
                    best = (gain[k], (f, k, float(vl[k]), float(vr[k])))
        if best[1]:
            f, k, vl, vr = best[1]
            middle = (vl + vr) / 2
            bounds = {0: ((low, high), (low, high)), 1: ((low, middle), (middle, high)), -1: ((middle, high), (low, middle))}[monotone[f]]
            goes = binned[rows, f] > k
            left = grow(rows[~goes], g, h, level + 1, *bounds[0])
            right = grow(rows[goes], g, h, level + 1, *bounds[1])
            nodes["feature"][me], nodes["threshold"][me], nodes["left"][me], nodes["right"][me] = f, float(cuts[f][k]), left, right
        return me

    trees = None
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-score))
        roots.append(grow(np.arange(len(y)), p - y, p * (1 - p), 0, -4.0, 4.0))
        made = {k: np.array(v) for k, v in nodes.items()}
        trees = Trees(made["feature"], made["threshold"], made["left"], made["right"], made["value"], roots[-1:], 0.0)
        score = score + trees.margin(x)
    return Trees(*(np.array(nodes[k]) for k in ("feature", "threshold", "left", "right", "value")), np.array(roots), bias)


def train(docs: DataFrame, labels: DataFrame) -> Trees | None:
    """Trees from a bounded labelled sample; None if it lacks one of the two labels."""
    sample = labelled_sample(docs, labels, "quality")
    width = len(FEATURES)

    def measured(data, offsets):
        counts, words = base_counts(data, offsets)
        x = features(data, offsets, counts, words)
        return {"x": pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), width).cast(pa.list_(pa.float64()))}

    rows = arrow_map(sample, "text", ["doc_id", "y"], "doc_id bigint, y int, x array<double>", measured).orderBy("doc_id", "y").toPandas()
    if rows["y"].nunique() < 2:
        return None
    return boost(np.array(rows["x"].tolist()), rows["y"].to_numpy(float), list(FEATURES.values()))


def judged(docs: DataFrame, model: Trees | None, keep: list[str], threshold: float = 0.5) -> DataFrame:
    """``keep`` columns, the base counts, base_failed, score and kept for every row."""
    def body(data, offsets):
        counts, words = base_counts(data, offsets)
        failed = base_failed(counts["n_words"], counts["n_repeat_words"])
        score = np.ones(len(failed)) if model is None else 1 / (1 + np.exp(-model.margin(features(data, offsets, counts, words))))
        return {k: counts[k] for k in BASE} | {"base_failed": failed, "score": score, "kept": ~failed & (score >= threshold)}

    types = dict(docs.dtypes)
    kept = ", ".join(f"`{c}` {types[c]}" for c in keep)
    schema = f"{kept}, {', '.join(f'{c} bigint' for c in BASE)}, base_failed boolean, score double, kept boolean"
    return arrow_map(docs, "text", keep, schema, body)


def filter_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with all their columns."""
    model = train(docs, labels)
    columns = docs.columns
    packed = docs.select(F.struct(*columns).alias("row"), F.col("text"))
    verdict = judged(packed, model, ["row"])
    return verdict.where("kept").select(*[F.col("row").getField(c).alias(c) for c in columns])


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return judged(docs, train(docs, table(spark, sf_dir, "labels")), ["doc_id"])
