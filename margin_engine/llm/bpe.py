"""Byte-level BPE encoding and decoding with overlapping chunks.

A text is cut into chunks that overlap. Every chunk is pre-tokenised on its own, in
parallel, from an arbitrary place; since a match of the pattern depends only on what
follows its start, two neighbours agree from the first boundary on that both have in
their overlap. There they are stitched: the left chunk's pieces up to that
boundary, the right chunk's from it. The last pieces of a chunk may be cut by its
end and are never used beyond the overlap's middle. If two chunks have no common
boundary (one endless run of letters, say), the left one is lengthened, twice as far each time, until they do.

A piece's bytes are merged in order of rank, of equal ranks the leftmost pair first, and each worker remembers
the pieces it has merged. Decoding joins the raw bytes of a piece's ids, and those of the pieces.

A text of one chunk (up to ``CHUNK`` characters) has nothing to stitch and is encoded where it is read.
The chunks of longer ones are dealt out and stitched per document afterwards, where
their ids are hashed in order.

Edge cases: a null or empty text has no ids; texts of any length are encoded whole, pieces of any length too;
repeated rows are encoded alike; rows that share a doc_id but not the text are kept
apart; an empty table gives an empty result; other columns are dropped.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import sys
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from margin_engine.llm.shared import table

CHUNK, OVERLAP = 1 << 15, 1 << 9
#: The code points that the tokenizer's pattern takes as white space (Unicode White_Space).
WHITE_SPACE = r"\u0009-\u000D\u0020\u0085\u00A0\u1680\u2000-\u200A\u2028\u2029\u202F\u205F\u3000"

#: Pieces that a worker remembers, and the bytes up to which one is worth it.
REMEMBERED, SHORT = 500_000, 64


#: What the digests need of a piece: its number of ids, their decimals joined by spaces, the bytes they decode to.
Piece = tuple[int, str, bytes]


class Codec(dict):
    """A rank file and a pre-token pattern; the dictionary holds the pieces merged so far."""

    def __init__(self, ranks_path: str, pattern: str):
        import regex

        super().__init__()
        with open(ranks_path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        own = pattern.replace(r"[^\s", "[^" + WHITE_SPACE).replace(r"\S", f"[^{WHITE_SPACE}]").replace(r"\s", f"[{WHITE_SPACE}]")
        self.pattern = regex.compile(own)
        self.token = [b""] * (max(self.ranks.values()) + 1)
        for piece, rank in self.ranks.items():
            self.token[rank] = piece
        self.decimal = [str(i) for i in range(len(self.token))]

    def merge(self, piece: bytes) -> list[int]:
        """Ids of one piece: the adjacent pair whose join has the least rank is joined, again and again."""
        ranks = self.ranks
        if piece in ranks:
            return [ranks[piece]]
        n = len(piece)
        if n <= SHORT:  # few pairs: looking through all of them is quicker than a heap
            get, none = ranks.get, len(self.token)
            parts = [piece[i : i + 1] for i in range(n)]
            pairs = [get(piece[i : i + 2], none) for i in range(n - 1)]
            while pairs and (least := min(pairs)) < none:
                i = pairs.index(least)
                parts[i] += parts.pop(i + 1)
                del pairs[i]
                if i < len(pairs):
                    pairs[i] = get(parts[i] + parts[i + 1], none)
                if i:
                    pairs[i - 1] = get(parts[i - 1] + parts[i], none)
            return [ranks[p] for p in parts]
        end = list(range(1, n + 1))  # of the part that begins at a place; 0 once it was joined to the part before it
        before = list(range(-1, n))
        waiting = [(r, i, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
        heapq.heapify(waiting)
        while waiting:
            _, i, to = heapq.heappop(waiting)
            middle = end[i]
            if not middle or middle >= n or end[middle] != to:
                continue  # one of the two parts has changed since
            end[i], end[middle] = to, 0
            if to < n:
                before[to] = i
                if (r := ranks.get(piece[i : end[to]])) is not None:
                    heapq.heappush(waiting, (r, i, end[to]))
            if (left := before[i]) >= 0 and (r := ranks.get(piece[left:to])) is not None:
                heapq.heappush(waiting, (r, left, to))
        ids, i = [], 0
        while i < n:
            ids.append(ranks[piece[i : end[i]]])
            i = end[i]
        return ids

    def __missing__(self, text: str) -> Piece:
        ids = self.merge(text.encode())
        made = (len(ids), " ".join([self.decimal[i] for i in ids]), b"".join([self.token[i] for i in ids]))
        if len(text) <= SHORT:
            if len(self) >= REMEMBERED:
                self.clear()
            self[text] = made
        return made

    def starts(self, text: str) -> list[int]:
        """Where the pre-tokens of ``text`` begin, and its end."""
        return [m.start() for m in self.pattern.finditer(text)] + [len(text)]

    def pieces(self, text: str) -> list[Piece]:
        return [self[t] for t in self.pattern.findall(text)]


def digests(pieces: list[Piece]) -> tuple[int, str, str]:
    counts, decimals, raw = zip(*pieces, strict=True) if pieces else ((), (), ())
    return sum(counts), hashlib.sha256(" ".join(decimals).encode()).hexdigest(), hashlib.sha256(b"".join(raw)).hexdigest()


def codec(ranks_path: str, pattern: str) -> Codec:
    """The worker's codec, read once per process."""
    held = vars(sys).setdefault("margin_engine_codecs", {})  # outlives the tasks of a worker
    if (key := (ranks_path, pattern)) not in held:
        held[key] = Codec(*key)
    return held[key]


def stitch(codec_: Codec, chunks: list[tuple[int, str, list[int]]]) -> list[Piece]:
    """The whole text's pieces from its chunks (offset, text, pre-token starts), in order.

    ``at`` is always a true boundary of the whole text, and ``starts`` hold from it on.
    """
    out: list[Piece] = []
    at, k, step = 0, 0, 1
    offset, text, starts = chunks[0]
    while True:
        last = k == len(chunks) - 1
        if last:
            end = len(text) + offset
        else:
            next_offset, next_text, next_starts = chunks[k + 1]
            # boundaries near the chunk's end may be artefacts of the cut; use those of the first half of the overlap
            safe = offset + len(text) - OVERLAP // 2
            mine = {s + offset for s in starts if max(at, next_offset) <= s + offset <= safe}
            end = next((s + next_offset for s in next_starts if s + next_offset in mine), -1)
            if end < 0:  # no agreement: lengthen this chunk by the next ones and look again from the last true boundary
                more = chunks[k + 1 : k + 1 + step]
                cuts = [*(b for b, _, _ in more[1:]), more[-1][0] + len(more[-1][1])]
                text = text[at - offset : next_offset - offset] + "".join(t[: to - b] for (b, t, _), to in zip(more, cuts, strict=True))
                k, step, offset = k + len(more), 2 * step, at
                starts = codec_.starts(text)
                continue
        inside = [s for s in starts if at <= s + offset < end] + [end - offset]
        out += [codec_[text[a:b]] for a, b in zip(inside, inside[1:], strict=False)]
        if last:
            return out
        at, k, step = end, k + 1, 1
        offset, text, starts = chunks[k]


def encoded(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) per row of ``docs``."""
    schema = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string"
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(ranks_path, pattern)
        for batch in batches:
            made = [digests(c.pieces(t.as_py())) for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array([m[0] for m in made], pa.int64()), pa.array([m[1] for m in made], pa.string()), pa.array([m[2] for m in made], pa.string())],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    short = rows.where(F.length("text") <= CHUNK).mapInArrow(whole, schema)
    long = rows.where(F.length("text") > CHUNK).withColumn("row", F.concat_ws(":", F.monotonically_increasing_id(), F.xxhash64("text")))
    begins = F.sequence(F.lit(0), F.length("text") - OVERLAP - 1, F.lit(CHUNK))
    dealt = long.select("doc_id", "row", F.explode(F.transform(begins, lambda b: F.struct(b.alias("begin"), F.substring("text", b + 1, F.lit(CHUNK + OVERLAP)).alias("chunk")))).alias("c"))
    dealt = dealt.select("doc_id", "row", "c.begin", "c.chunk").repartition("row", "begin")

    def pretokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(ranks_path, pattern)
        for batch in batches:
            starts = [c.starts(t.as_py()) for t in batch.column("chunk")]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(starts, pa.list_(pa.int32()))], names=["doc_id", "row", "begin", "chunk", "starts"])

    def join(group: pd.DataFrame) -> pd.DataFrame:
        c = codec(ranks_path, pattern)
        group = group.sort_values("begin")
        pieces = stitch(c, [(int(b), t, [int(x) for x in s]) for b, t, s in zip(group["begin"], group["chunk"], group["starts"], strict=True)])
        n, a, b = digests(pieces)
        return pd.DataFrame({"doc_id": group["doc_id"].iloc[:1], "n_tokens": [n], "ids_sha256": [a], "decoded_sha256": [b]})

    cut_up = dealt.mapInArrow(pretokens, "doc_id bigint, row string, begin int, chunk string, starts array<int>")
    return short.unionByName(cut_up.groupBy("row").applyInPandas(join, schema))


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from margin_engine import _tokenizer_assets

    return encoded(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
