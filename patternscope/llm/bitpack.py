"""Token ids in fixed-width bit packing: a binary shard format with block offsets, its writer and readers.

Shard layout (little endian): 8-byte magic, then ``bits, block, docs, ids, words`` as u64; document ids as i64; one null
flag byte per document; ``docs + 1`` id offsets as u64; one byte offset per block as u64; the packed u64 words. A block holds
``block`` ids (a multiple of 64, so that each block begins on a word), hence any range of ids is read by unpacking only the
blocks that it touches.
"""

from __future__ import annotations

import zlib
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ._common import fresh_path, tidy
from .tokens import encoder

MAGIC = b"BITSHRD1"
BLOCK = 1024


def min_bits(vocab: int) -> int:
    return max(1, (vocab - 1).bit_length())


def pack(ids: np.ndarray, bits: int) -> np.ndarray:
    """u64 words holding ``ids`` at ``bits`` each, the lowest bits first."""
    ids = np.asarray(ids, dtype=np.uint64)
    if bits in (8, 16, 32):
        raw = ids.astype(f"<u{bits // 8}").tobytes()
        return np.frombuffer(raw + bytes(-len(raw) % 8), dtype="<u8")
    at = np.arange(len(ids), dtype=np.uint64) * np.uint64(bits)
    word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
    out = np.zeros((len(ids) * bits + 63) // 64 + 1, dtype=np.uint64)
    np.bitwise_or.at(out, word, ids << shift)
    over = shift + np.uint64(bits) > 64
    np.bitwise_or.at(out, word[over] + 1, ids[over] >> (np.uint64(64) - shift[over]))
    return out[: (len(ids) * bits + 63) // 64].astype("<u8")


def unpack(words: np.ndarray, bits: int, n: int) -> np.ndarray:
    """The first ``n`` ids of ``words`` as u32."""
    if bits in (8, 16, 32):
        return np.frombuffer(words.tobytes(), dtype=f"<u{bits // 8}")[:n].astype("<u4")
    padded = np.append(words.astype(np.uint64), np.uint64(0))
    at = np.arange(n, dtype=np.uint64) * np.uint64(bits)
    word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
    low = padded[word] >> shift
    high = np.where(shift > 0, padded[word + 1] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
    return ((low | high) & np.uint64((1 << bits) - 1)).astype("<u4")


def write_shard(doc_ids: list, ids: list[np.ndarray], bits: int, block: int = BLOCK) -> bytes:
    if block % 64:
        raise ValueError("block must be a multiple of 64")
    flat = np.concatenate(ids) if ids else np.zeros(0, np.uint32)
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype("<u8")
    words = pack(flat, bits)
    starts = np.arange(0, len(flat), block, dtype="<u8") * bits // 8
    head = np.array([bits, block, len(doc_ids), len(flat), len(words)], dtype="<u8")
    names = np.array([0 if d is None else d for d in doc_ids], dtype="<i8")
    nulls = np.array([d is None for d in doc_ids], dtype=np.uint8)
    return b"".join([MAGIC, head.tobytes(), names.tobytes(), nulls.tobytes(), offsets.tobytes(), starts.astype("<u8").tobytes(), words.tobytes()])


class ShardReader:
    """Reads a shard from its bytes; ``ids(i, j)`` unpacks only the blocks of that range."""

    def __init__(self, raw: bytes):
        if raw[:8] != MAGIC:
            raise ValueError("not a token shard")
        self.bits, self.block, self.docs, self.total, words = (int(x) for x in np.frombuffer(raw, "<u8", 5, 8))
        at = 48
        names = np.frombuffer(raw, "<i8", self.docs, at)
        at += 8 * self.docs
        nulls = np.frombuffer(raw, np.uint8, self.docs, at)
        at += self.docs
        self.doc_ids = [None if z else int(d) for d, z in zip(names, nulls)]
        self.offsets = np.frombuffer(raw, "<u8", self.docs + 1, at).astype(np.int64)
        at += 8 * (self.docs + 1)
        blocks = -(-self.total // self.block)
        self.starts = np.frombuffer(raw, "<u8", blocks, at).astype(np.int64)
        self.words = np.frombuffer(raw, "<u8", words, at + 8 * blocks)

    def ids(self, start: int = 0, stop: int | None = None) -> np.ndarray:
        stop = self.total if stop is None else min(stop, self.total)
        if start >= stop:
            return np.zeros(0, "<u4")
        first, last = start // self.block, (stop - 1) // self.block
        base = first * self.block
        lo = int(self.starts[first]) // 8
        hi = int(self.starts[last + 1]) // 8 if last + 1 < len(self.starts) else len(self.words)
        return unpack(self.words[lo:hi], self.bits, stop - base)[start - base :]

    def document(self, i: int) -> np.ndarray:
        return self.ids(int(self.offsets[i]), int(self.offsets[i + 1]))


SHARD_SCHEMA = "part int, seq int, n_docs long, n_ids long, payload binary"


def write_token_shards(docs: DataFrame, path: str, tokenizer_path: str, kind: str = "byte", end_id: int = 2, shard_ids: int = 2_000_000) -> None:
    """Encode ``docs(doc_id, text)`` in ascending ``doc_id`` order and write shards to ``path``.

    One range shuffle of the texts orders them; each task encodes its range as a stream and closes a shard after
    ``shard_ids`` ids, so memory is bounded by a shard and one Arrow batch. Rows that share a ``doc_id`` follow each other in
    the order of their texts; null ids come first; a null text counts as empty. Other columns are ignored.
    """

    def encode(batches):
        enc = encoder(tokenizer_path, kind)
        bits, part, seq = min_bits(max(enc.vocab, end_id + 1)), TaskContext.get().partitionId(), 0
        names, ids, held = [], [], 0
        end = np.array([end_id], dtype=enc.dtype)

        def shard():
            return pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "seq": pa.array([seq], pa.int32()), "n_docs": pa.array([len(names)], pa.int64()), "n_ids": pa.array([held], pa.int64()), "payload": pa.array([write_shard(names, ids, bits)], pa.binary())})

        for b in batches:
            texts = ["" if t is None else t for t in b.column("text").to_pylist()]
            for name, got in zip(b.column("doc_id").to_pylist(), enc.encode(texts)):
                names.append(name)
                ids.append(np.concatenate([got, end]))
                held += len(got) + 1
                if held >= shard_ids:
                    yield shard()
                    seq, names, ids, held = seq + 1, [], [], 0
        if names:
            yield shard()

    spark = docs.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = docs.select("doc_id", "text").repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "text")
    ordered.mapInArrow(tidy(encode), SHARD_SCHEMA).write.parquet(path)


def read_token_shards(spark: SparkSession, path: str) -> DataFrame:
    """One row per document, read from the shards: ``doc_id, start, n_tokens, ids_crc32``."""

    def decode(batches):
        for b in batches:
            for part, seq, raw in zip(b.column("part").to_pylist(), b.column("seq").to_pylist(), b.column("payload").to_pylist()):
                r = ShardReader(raw)
                flat = r.ids()
                edges = r.offsets
                crcs = [zlib.crc32(memoryview(flat[edges[i] : edges[i + 1]]).cast("B")) if edges[i + 1] > edges[i] else 0 for i in range(r.docs)]
                yield pa.RecordBatch.from_pydict(
                    {"part": pa.array([part] * r.docs, pa.int32()), "seq": pa.array([seq] * r.docs, pa.int32()), "doc_id": pa.array(r.doc_ids, pa.int64()), "local": pa.array(edges[:-1], pa.int64()), "n_tokens": pa.array(np.diff(edges), pa.int64()), "ids_crc32": pa.array(crcs, pa.int64())}
                )

    shards = spark.read.schema(SHARD_SCHEMA).parquet(path)
    # One slim row per shard of two million ids, not per document.
    before = Window.orderBy("part", "seq").rowsBetween(Window.unboundedPreceding, -1)
    bases = shards.select("part", "seq", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).alias("base"))
    rows = shards.select("part", "seq", "payload").mapInArrow(tidy(decode, holds_model=False), "part int, seq int, doc_id long, local long, n_tokens long, ids_crc32 long")
    return rows.join(bases, ["part", "seq"]).select("doc_id", (F.col("base") + F.col("local")).alias("start"), "n_tokens", "ids_crc32")


def export_shards(spark: SparkSession, path: str, folder: str) -> list[str]:
    """Copy shards to plain files of the same bytes in a folder of the driver, one shard at a time."""
    out = []
    for row in spark.read.schema(SHARD_SCHEMA).parquet(path).orderBy("part", "seq").toLocalIterator():
        target = Path(folder) / f"tokens-{row.part:06d}-{row.seq:04d}.bits"
        target.write_bytes(bytes(row.payload))
        out.append(str(target))
    return out


def token_table(docs: DataFrame, tokenizer_path: str, kind: str = "byte", end_id: int = 2, path: str | None = None) -> DataFrame:
    """Write ``docs`` as token shards (to ``path`` or a scratch folder) and return what reading them back gives."""
    spark = docs.sparkSession
    path = path or fresh_path(spark, "token-shards")
    write_token_shards(docs, path, tokenizer_path, kind, end_id)
    return read_token_shards(spark, path)
