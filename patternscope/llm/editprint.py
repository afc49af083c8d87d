"""Document fingerprints by a randomised edit embedding.

A shared random walk reads a text character by character: at step j the walk emits the character under its pointer, and the
pointer moves on or stays by a random bit that all texts share for (j, character). Texts within a small edit distance fall
into step again soon after an edit, so the Hamming distance of their walks follows their edit distance. A fingerprint samples
the walk: slot k keeps the symbol at the step with the least random rank among the steps j = k mod slots that the walk has
made, so fingerprints of texts of different length compare steps of the same number, and the share of equal slots estimates
the Hamming likeness of the walks over the longer one; slots that neither walk reaches do not count. Samples also give band keys for candidate search before verification.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import materialise, spans, tidy
from .neardup import components

SLOTS = 128
CLASSES = 256
_ROWS = 4096
POOL_CHARS = 12_000_000


@lru_cache(maxsize=64)
def _moves(seed: int, block: int) -> np.ndarray:
    """Random bits for steps block*_ROWS.. by character class; class 0 ends a text and never moves."""
    bits = np.random.default_rng([seed, 1, block]).integers(0, 2, (_ROWS, CLASSES), dtype=np.uint8)
    bits[:, 0] = 0
    return bits


@lru_cache(maxsize=4)
def _ranks(seed: int, slots: int, blocks: int) -> tuple[np.ndarray, np.ndarray]:
    """For the first blocks*_ROWS steps, whether the step has the least rank of its slot so far; and those least ranks."""
    least = np.full(slots, np.inf)
    flags = []
    for b in range(blocks):
        ranks = np.random.default_rng([seed, 2, b]).random((_ROWS // slots, slots))
        run = np.minimum.accumulate(np.minimum(ranks, least), axis=0)
        flags.append((ranks <= run).ravel())
        least = run[-1]
    return np.concatenate(flags), least


def classes_of(text: str) -> np.ndarray:
    """A class 1..255 for each code point."""
    cp = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4")
    return (((cp * np.uint32(2654435761)) >> np.uint32(7)) % np.uint32(CLASSES - 1) + 1).astype(np.uint8)


def walk(parts: list[np.ndarray], seed: int = 7, slots: int = SLOTS) -> np.ndarray:
    """Fingerprints (texts x slots bytes) of texts given by their classes. Slots that no step has reached hold 0."""
    out = np.zeros((len(parts), slots), np.uint8)
    lengths = np.array([len(p) for p in parts], dtype=np.int64)
    flat = np.zeros(int(lengths.sum()) + len(parts), np.uint8)
    starts = np.concatenate([[0], np.cumsum(lengths + 1)[:-1]]).astype(np.int64)
    for s, p in zip(starts, parts):
        flat[s : s + len(p)] = p
    lane = np.flatnonzero(lengths > 0)
    at = starts[lane]
    salt = (np.arange(slots, dtype=np.uint32) * 151 + 17).astype(np.uint32)
    block = 0
    while len(lane):
        moves = _moves(seed, block)
        keep, _ = _ranks(seed, slots, 1 << block.bit_length())
        keep = keep[block * _ROWS : (block + 1) * _ROWS]
        for j in range(_ROWS):
            if j & 127 == 0 and j + block:
                alive = flat[at] != 0
                if not alive.all():
                    lane, at = lane[alive], at[alive]
                    if not len(lane):
                        break
            c = flat.take(at)
            if keep[j]:
                k = j % slots
                # The symbol is mixed with the step, as the same class at another step is another sample.
                mark = ((c.astype(np.uint32) + np.uint32((block * _ROWS + j) * 2654435761 & 0xFFFFFFFF)) * np.uint32(2246822519) + salt[k]) >> np.uint32(24)
                live = c != 0
                out[lane[live], k] = np.maximum(mark[live], 1)
            at += moves[j].take(c)
        block += 1
    return out


def likeness(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Share of equal slots, row by row, among those that at least one of two walks has reached; 1 where neither has any."""
    met = (a != 0) | (b != 0)
    many = met.sum(axis=-1)
    return np.where(many > 0, ((a == b) & met).sum(axis=-1) / np.maximum(many, 1), 1.0)


def edited(text: str, follower: str) -> str:
    """The last half of ``text`` replaced by as much of the start of ``follower``."""
    half = len(text) // 2
    return text[: len(text) - half] + follower[:half]


SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, part int, role string, text string"


def _compare(rows: list[tuple], part: int, slots: int, seed: int) -> pa.RecordBatch:
    """rows: (doc_id, text, text of the next document)."""
    texts, nexts = [r[1] for r in rows], [r[2] for r in rows]
    changed = [edited(t, n) for t, n in zip(texts, nexts)]
    # In a stream most of the next texts are the following row's own.
    own = walk([classes_of(t) for t in texts], seed, slots)
    new = walk([classes_of(t) for t in changed], seed, slots)
    follow = np.empty_like(own)
    odd = [i for i in range(len(rows)) if i + 1 == len(rows) or nexts[i] is not texts[i + 1]]
    follow[:-1] = own[1:]
    if odd:
        follow[odd] = walk([classes_of(nexts[i]) for i in odd], seed, slots)
    return pa.RecordBatch.from_pydict(
        {
            "doc_id": pa.array([r[0] for r in rows], pa.int64()),
            "n_chars": pa.array([len(t) for t in texts], pa.int64()),
            "edited_sha256": pa.array([hashlib.sha256(t.encode("utf-8", "surrogatepass")).hexdigest() for t in changed]),
            "fingerprint": pa.array([x.tobytes().hex() for x in own]),
            "edited_fingerprint": pa.array([x.tobytes().hex() for x in new]),
            "near_edited": pa.array(likeness(own, new), pa.float64()),
            "near_next": pa.array(likeness(own, follow), pa.float64()),
            "part": pa.array([part] * len(rows), pa.int32()),
            "role": pa.array(["row"] * len(rows)),
            "text": pa.array([None] * len(rows), pa.string()),
        }
    )


def _edge(doc_id, text: str, part: int, role: str) -> dict:
    return {"doc_id": doc_id, "part": part, "role": role, "text": text, "n_chars": None, "edited_sha256": None, "fingerprint": None, "edited_fingerprint": None, "near_edited": None, "near_next": None}


def neighbour_fingerprints(docs: DataFrame, slots: int = SLOTS, seed: int = 7) -> DataFrame:
    """Fingerprints of every row of ``docs(doc_id, text)``, of its edited text and of the next row's text.

    The next row is the next in ascending ``doc_id`` (rows of one id in the order of their texts; null ids first), after the
    last the first. A null text counts as empty; two empty texts are alike (1.0). One range shuffle of the texts gives the
    order; tasks stream over their range, and only the last row of a range meets the first row of the next one in a join.
    """
    spark = docs.sparkSession

    def stream(batches):
        part, held, chars, first, schema = TaskContext.get().partitionId(), [], 0, True, None
        for b in batches:
            for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist()):
                text = text or ""
                if first:
                    yield pa.RecordBatch.from_pylist([_edge(doc, text, part, "head")], schema=ARROW)
                    first = False
                held.append((doc, text))
                chars += len(text)
                if chars >= POOL_CHARS and len(held) > 1:
                    yield _compare([(d, t, n) for (d, t), (_, n) in zip(held, held[1:])], part, slots, seed)
                    held, chars = held[-1:], len(text)
        if len(held) > 1:
            yield _compare([(d, t, n) for (d, t), (_, n) in zip(held, held[1:])], part, slots, seed)
        if held:
            yield pa.RecordBatch.from_pylist([_edge(*held[-1], part, "tail")], schema=ARROW)

    def finish(batches):
        for b in batches:
            rows = list(zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), b.column("follower").to_pylist()))
            yield _compare(rows, -1, slots, seed)

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = docs.select("doc_id", "text").repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "text")
    rows = materialise(ordered.mapInArrow(stream, SCHEMA), "edit-walks")
    heads = rows.filter("role = 'head'")
    order = sorted(r.part for r in heads.select("part").collect())  # one number per task
    following = dict(zip(order, order[1:] + order[:1]))
    after = F.create_map(*(F.lit(x) for kv in (following or {-1: -1}).items() for x in kv))
    tails = rows.filter("role = 'tail'").select("doc_id", "text", after[F.col("part")].alias("next_part"))
    pairs = tails.join(heads.select(F.col("part").alias("next_part"), F.col("text").alias("follower")), "next_part")
    last = pairs.select("doc_id", "text", "follower").mapInArrow(finish, SCHEMA)
    return rows.filter("role = 'row'").unionByName(last).drop("part", "role", "text")


ARROW = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64()), ("part", pa.int32()), ("role", pa.string()), ("text", pa.string())])


def fingerprints(docs: DataFrame, slots: int = SLOTS, seed: int = 7) -> DataFrame:
    """``doc_id, n_chars, fingerprint`` (hex) of every row; equal texts have equal fingerprints."""

    def run(batches):
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            prints = walk([classes_of(t) for t in texts], seed, slots)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array([len(t) for t in texts], pa.int64()), pa.array([x.tobytes().hex() for x in prints], pa.string())], names=["doc_id", "n_chars", "fingerprint"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_chars long, fingerprint string")


def edit_distance(a: str, b: str, most: int) -> int:
    """Levenshtein distance if at most ``most``, else ``most`` + 1: furthest-reaching diagonals, O((n + m) + most^2) steps.
    Diagonal k holds the points i of ``a`` and i - k of ``b``."""
    n, m = len(a), len(b)
    if abs(n - m) > most:
        return most + 1
    reach: dict = {}
    for d in range(most + 1):
        nxt = {}
        for k in range(-d, d + 1):
            # From the left a character of a goes, from the same diagonal one is replaced, from the right one of b comes in.
            i = max(reach.get(k - 1, -2) + 1, reach.get(k, -2) + 1, reach.get(k + 1, -2)) if d else 0
            i = min(i, n, m + k)
            j = i - k
            if i < 0 or j < 0:
                continue
            while i + 64 <= n and j + 64 <= m and a[i : i + 64] == b[j : j + 64]:
                i, j = i + 64, j + 64
            while i < n and j < m and a[i] == b[j]:
                i, j = i + 1, j + 1
            if i >= n and j >= m:
                return d
            nxt[k] = i
        reach = nxt
    return most + 1


def band_keys(prints: np.ndarray, bands: int, seed: int) -> np.ndarray:
    """texts x bands 64-bit keys, each the bytes of eight random slots."""
    rng = np.random.default_rng([seed, 3])
    picks = np.array([rng.choice(prints.shape[1], 8, replace=False) for _ in range(bands)])
    return np.ascontiguousarray(prints[:, picks]).view(np.int64)[:, :, 0]


def links_between(x: list[tuple[int, str]], y: list[tuple[int, str]] | None, percent: int) -> list[tuple[int, int]]:
    """A spanning forest of the links in a block (``y`` None) or between two. What two texts have more of a class of characters
    than the other bounds their distance from below; pairs within that bound are measured, the closest first, unless joined."""
    both = x if y is None else x + y
    counts = np.array([np.bincount(classes_of(t), minlength=CLASSES) for _, t in both], np.int64)
    lengths = counts.sum(axis=1)
    found = []
    for i in range(len(x)):
        at = i + 1 if y is None else len(x)
        gap = counts[at:] - counts[i]
        least = np.maximum(np.maximum(gap, 0).sum(axis=1), np.maximum(-gap, 0).sum(axis=1))
        most = percent * np.maximum(lengths[at:], lengths[i]) // 100
        found += [(int(least[j]), i, at + int(j), int(most[j])) for j in np.flatnonzero(least <= most)]
    root: dict = {}

    def find(v: int) -> int:
        while root.setdefault(v, v) != v:
            root[v] = root[root[v]]
            v = root[v]
        return v

    out = []
    for _, i, j, most in sorted(found):
        ra, rb = find(both[i][0]), find(both[j][0])
        if ra != rb and edit_distance(both[i][1], both[j][1], most) <= most:
            root[max(ra, rb)] = min(ra, rb)
            out.append((both[i][0], both[j][0]))
    return out


def edit_near_duplicates(docs: DataFrame, percent: int = 2, walks: int = 8, bands: int = 16, slots: int = SLOTS, seed: int = 7, block: int = 128) -> DataFrame:
    """``doc_id, n_chars, component_id, kept`` of every row of ``docs(doc_id, text)``.

    Two texts are linked if their edit distance is at most ``percent`` hundredths of the longer one's length; a component's id
    is its smallest ``doc_id``, which is kept. Null texts count as empty, rows of one ``doc_id`` as one node; rows without an
    id are left out: null component, kept. Texts that share a band of eight slots are candidates; a candidate component is
    compared pair by pair in blocks of ``block`` texts, each pair exactly, so a pair needs no band of its own. One walk may
    never fall into step again after an edit, so bands come from several independent ones.
    """

    def features(batches):
        for b in batches:
            ids, texts = b.column("doc_id").to_pylist(), b.column("text").to_pylist()
            for at, upto in spans(texts):
                parts = [classes_of(t) for t in texts[at:upto]]
                keys = np.hstack([band_keys(walk(parts, seed + w, slots), bands, seed + w) for w in range(walks)])
                yield pa.RecordBatch.from_arrays([pa.array(ids[at:upto], pa.int64()), pa.array(list(keys), pa.list_(pa.int64()))], names=["rep", "bands"])

    text = F.coalesce("text", F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.unhex(F.sha2(text, 256)).alias("digest"))
    told = materialise(rows.select("doc_id", F.length("text").cast("long").alias("n_chars"), "digest"), "edit-rows")
    copies = told.filter("doc_id is not null").groupBy("digest").agg(F.min("doc_id").alias("rep"), F.first("n_chars").alias("n_chars"))
    # A shorter text has no room for one edit, not even towards a longer one.
    reps = materialise(copies.filter((F.col("n_chars") + 1) * percent >= 100).select("rep", "digest"), "edit-texts")
    whole = rows.withColumnRenamed("doc_id", "rep").join(reps, ["rep", "digest"]).dropDuplicates(["rep", "digest"]).select("rep", "digest", "text")
    prints = whole.select(F.col("rep").alias("doc_id"), "text").mapInArrow(tidy(features, holds_model=False), "rep long, bands array<long>")
    keyed = prints.select("rep", F.posexplode("bands").alias("band", "key")).select("rep", F.xxhash64("band", "key").alias("key"))
    stars = keyed.select(F.min("rep").over(Window.partitionBy("key")).alias("a"), F.col("rep").alias("b")).filter("b > a")
    groups = materialise(components(stars, "edit-candidates"), "edit-groups")

    n_blocks = F.ceil(F.col("size") / block).cast("int")
    sizes = groups.groupBy("component").agg(F.count("*").alias("size"))
    dealt = groups.join(sizes, "component").select(F.col("node").alias("rep"), "component", n_blocks.alias("blocks"), F.pmod(F.xxhash64("node", F.lit(9)), n_blocks).cast("int").alias("block"))
    partner = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    met = whole.join(dealt, "rep").withColumn("with", partner).select("component", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), "rep", "block", "text")

    def compare(key, table):
        i, j = key[1].as_py(), key[2].as_py()
        sides: dict = {i: [], j: []}
        for r, b, t in zip(*(table.column(c).to_pylist() for c in ("rep", "block", "text"))):
            sides[b].append((r, t))
        found = links_between(sides[i], None if i == j else sides[j], percent) if sides[i] and sides[j] else []
        return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})

    links = met.groupBy("component", "i", "j").applyInArrow(compare, "a long, b long")
    same = told.join(copies.select("digest", "rep"), "digest").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))
    joined = components(links.unionByName(same), "edit-links")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    out = told.join(joined.withColumnRenamed("node", "doc_id").distinct(), "doc_id", "left").select("doc_id", "n_chars", component.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
