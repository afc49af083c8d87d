"""Best-fit-decreasing packing of token pieces into fixed-length sequences.

Lengths are integers up to the capacity, so pieces of one length are interchangeable and bins with one remaining capacity are
too. The decreasing pass therefore runs on the driver over the length histogram (at most ``capacity`` counts, whatever the
input) and over intervals of bins; a segment tree over remaining capacities finds the tightest open bin. The executors only
look up where the pass has put the r-th piece of each length. The result is the sequential algorithm's, for any input size.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import materialise, tidy
from .tokens import encoder


class CapacityTree:
    """Segment tree over capacities 0..top; a node is true if some capacity below it has an open bin."""

    def __init__(self, top: int):
        self.leaves = 1 << top.bit_length()
        self.node = [False] * (2 * self.leaves)

    def mark(self, cap: int, on: bool) -> None:
        i = cap + self.leaves
        self.node[i] = on
        while i > 1:
            i >>= 1
            self.node[i] = self.node[2 * i] or self.node[2 * i + 1]

    def tightest(self, need: int) -> int:
        """The smallest open capacity of at least ``need``, or -1."""
        i = need + self.leaves
        if self.node[i]:
            return need
        while i > 1:
            if not i & 1 and self.node[i + 1]:
                i += 1
                while i < self.leaves:
                    i = 2 * i if self.node[2 * i] else 2 * i + 1
                return i - self.leaves
            i >>= 1
        return -1


def best_fit_decreasing(counts: dict[int, int], capacity: int) -> tuple[list[tuple[int, int, int, int, int, int]], int]:
    """Packs ``counts[length]`` pieces of each length; returns placements and the number of bins.

    A placement ``(length, first, last, per_bin, bin, offset)`` says that pieces first..last-1 of that length go to the bins
    from ``bin`` on, ``per_bin`` to each, the first of a bin at ``offset``.
    """
    tree, open_bins, bins, out = CapacityTree(capacity), {}, 0, []

    def put(cap: int, start: int, n: int) -> None:
        if n > 0 and cap > 0:
            if not open_bins.get(cap):
                tree.mark(cap, True)
            open_bins.setdefault(cap, []).append((start, n))

    for length in sorted((x for x in counts if counts[x] > 0), reverse=True):
        left, rank = counts[length], 0
        while left:
            cap = tree.tightest(length)
            if cap < 0:
                cap, per = capacity, capacity // length
                n = -(-left // per)
                start, bins = bins, bins + n
            else:
                per = cap // length
                start, n = open_bins[cap].pop()
                used = min(n, -(-left // per))
                if used < n:
                    open_bins[cap].append((start + used, n - used))
                elif not open_bins[cap]:
                    tree.mark(cap, False)
                n = used
            took = min(left, n * per)
            full, rest = divmod(took, per)
            out.append((length, rank, rank + took, per, start, capacity - cap))
            put(cap - per * length, start, full)
            if rest:
                put(cap - rest * length, start + full, 1)
            rank, left = rank + took, left - took
    return out, bins


RUN = 1 << 14
PIECES = "doc_id long, piece int, start long, length int, ids_crc32 long, shard int, rank_in_shard long"


def token_pieces(docs: DataFrame, tokenizer_path: str, kind: str, end_id: int, capacity: int) -> DataFrame:
    """Encode each text with its end id and cut it into pieces of at most ``capacity`` ids. A null text counts as empty."""

    def cut(batches):
        enc, shard, seen = encoder(tokenizer_path, kind), TaskContext.get().partitionId(), np.zeros(capacity + 1, np.int64)
        end = np.array([end_id], dtype="<u4")
        for b in batches:
            rows: list[tuple] = []
            texts = ["" if t is None else t for t in b.column("text").to_pylist()]
            for doc, got in zip(b.column("doc_id").to_pylist(), enc.encode(texts)):
                ids = np.concatenate([got.astype("<u4"), end])
                for k, at in enumerate(range(0, len(ids), capacity)):
                    part = ids[at : at + capacity]
                    rows.append((doc, k, at, len(part), zlib.crc32(part.tobytes()), shard, int(seen[len(part)])))
                    seen[len(part)] += 1
            cols = list(zip(*rows)) or [()] * 7
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], names=["doc_id", "piece", "start", "length", "ids_crc32", "shard", "rank_in_shard"])

    return docs.select("doc_id", "text").mapInArrow(tidy(cut), PIECES)


def pack_documents(docs: DataFrame, tokenizer_path: str, kind: str = "word", end_id: int = 0, capacity: int = 2048) -> DataFrame:
    """Pieces of ``docs(doc_id, text)`` with their places: ``doc_id, piece, start, length, ids_crc32, sequence_id, offset``.

    Only documents longer than ``capacity`` are cut. Repeated rows are packed as often as they occur; an empty or null text is
    its end id alone; an empty table gives no rows. Pieces of one length may swap places between equal bins, never sizes.
    """
    spark = docs.sparkSession
    pieces = materialise(token_pieces(docs, tokenizer_path, kind, end_id, capacity), "pieces")
    local = materialise(pieces.groupBy("shard", "length").agg(F.count("*").alias("n")), "piece-counts")
    counts = {r.length: r.n for r in local.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` rows
    placed, _ = best_fit_decreasing(counts, capacity)
    plan = spark.createDataFrame(placed or [(0, 0, 0, 1, 0, 0)], "of_length int, from_rank long, to_rank long, per_bin long, bin long, at int")
    before = Window.partitionBy("length").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    bases = local.select("shard", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    ranked = pieces.join(bases, ["shard", "length"]).withColumn("rank", F.col("base") + F.col("rank_in_shard"))
    # Placements meet pieces by length and run of ranks, so neither a frequent length nor the plan lands in one task whole.
    runs = plan.withColumn("run", F.explode(F.sequence(F.floor(F.col("from_rank") / RUN), F.floor((F.greatest("to_rank", F.col("from_rank") + 1) - 1) / RUN))))
    ranked = ranked.withColumn("run", F.floor(F.col("rank") / RUN))
    found = ranked.join(runs, (F.col("length") == F.col("of_length")) & (ranked["run"] == runs["run"]) & (F.col("rank") >= F.col("from_rank")) & (F.col("rank") < F.col("to_rank")))
    slot = F.col("rank") - F.col("from_rank")
    return found.select(
        "doc_id", "piece", "start", F.col("length").cast("long").alias("length"), "ids_crc32",
        (F.col("bin") + F.floor(slot / F.col("per_bin"))).cast("long").alias("sequence_id"),
        (F.col("at") + slot % F.col("per_bin") * F.col("length")).cast("long").alias("offset"),
    )
