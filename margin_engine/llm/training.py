"""Bounded labelled samples and Arrow plumbing that the trained operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from margin_engine.llm import textkit as tk

#: At most so many labelled rows train a model; they are the first in a hash order, so the choice is repeatable.
TRAIN_ROWS = 20_000


def fold(doc_id: Column) -> Column:
    """crc32 of the doc_id's decimal text, modulo 5; 0 is held out."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, most: int = TRAIN_ROWS) -> DataFrame:
    """(doc_id, text, y) of at most ``most`` labelled rows outside the held-out fold.

    The ids are chosen from the label table alone; only they are broadcast, so the
    texts are read once and not shuffled.
    """
    usable = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & (fold(F.col("doc_id")) != 0))
    chosen = usable.select("doc_id", F.col(label).cast("int").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id", "y").limit(most)
    return docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")


def arrow_map(df: DataFrame, text: str, keep: list[str], schema: str, body: Callable[[np.ndarray, np.ndarray], dict[str, np.ndarray]]) -> DataFrame:
    """``body(bytes, offsets)`` over runs of documents of bounded bytes; ``keep`` columns pass through.

    ``body`` returns one value per document and column, in the order of ``schema``'s further columns.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = tk.buffers(batch.column(len(keep)))
            for first, last, data, offs in tk.slices(raw, offsets):
                made = body(data, offs)
                columns = [batch.column(i).slice(first, last - first) for i in range(len(keep))]
                yield pa.RecordBatch.from_arrays([*columns, *(v if isinstance(v, pa.Array) else pa.array(v) for v in made.values())], names=[*keep, *made])

    return df.select(*keep, text).mapInArrow(run, schema)


def grouped(counts: np.ndarray) -> np.ndarray:
    """Document index of every item, from the documents' item counts."""
    return np.repeat(np.arange(len(counts)), counts)
