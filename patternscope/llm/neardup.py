"""Near-duplicate grouping of documents by SuperMinHash signatures, banding, exact verification and union of links.

Each element of a set draws one random permutation of the signature's slots and ranks them by correlated values (rank in the
permutation plus a fraction), so a slot's minimum has less variance than with independent hashes, and an element's ranks
stop as soon as every slot of the set holds a smaller one. Bands of the signature propose candidates; candidates are grouped by
connected components and compared in bounded blocks, a pair at a time where its ends are not linked yet, on their full sets.
In a component of many blocks a block first meets itself and a few pivots; what that joins to the main part of the component
need not meet the rest of that part again. Documents of equal sets enter through one representative, so a group of copies of
any size costs one row.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import materialise, spans, tidy

SLOTS, BLOCK, PIVOTS = 128, 256, 16
_FACTOR = np.uint64(0x9E3779B97F4A7C15 | 1)


def digest_of(elements: np.ndarray) -> bytes:
    return hashlib.blake2b(elements.tobytes(), digest_size=16).digest()


def _mix(x: np.ndarray) -> np.ndarray:
    """A finaliser that spreads 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_sets(texts: list[str], words: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text, one after the other, and the number of each text's.

    Words are runs of anything but ASCII white space, A-Z in lower case. A shingle is ``words`` words; a text of fewer words has
    one shingle of all of them; a text without words has none.
    """
    raw = [t.encode("utf-8", "surrogatepass").lower() for t in texts]
    sizes = np.array([len(r) for r in raw], np.int64)
    buf = np.frombuffer(b" ".join(raw) + b" ", np.uint8)
    starts_of = np.cumsum(sizes + 1) - sizes - 1
    blank = (buf == 32) | ((buf >= 9) & (buf <= 13))
    edge = np.flatnonzero(np.diff(np.concatenate([[True], blank, [True]]).astype(np.int8)))
    begin, end = edge[0::2], edge[1::2]
    if not len(begin):
        return np.zeros(0, np.uint64), np.zeros(len(texts), np.int64)
    # A word's hash: its bytes as digits to an odd base modulo 2^64, from running sums of the whole buffer.
    power = np.empty(len(buf) + 1, np.uint64)
    power[0] = 1
    with np.errstate(over="ignore"):
        power[1:] = _FACTOR
        np.multiply.accumulate(power, out=power)
        run = np.concatenate([[np.uint64(0)], np.cumsum((buf.astype(np.uint64) + np.uint64(1)) * power[:-1], dtype=np.uint64)])
        inverse = np.uint64(pow(int(_FACTOR), -1, 1 << 64))
        back = np.empty(len(buf) + 1, np.uint64)
        back[0] = 1
        back[1:] = inverse
        np.multiply.accumulate(back, out=back)
        h = _mix((run[end] - run[begin]) * back[begin] + (end - begin).astype(np.uint64))
    doc = np.searchsorted(starts_of, begin, side="right") - 1
    many = np.bincount(doc, minlength=len(texts))
    first = np.cumsum(many) - many
    with np.errstate(over="ignore"):
        # Full shingles begin at every word with `words` - 1 more of its document behind it.
        at = np.arange(len(h))
        ok = at + words <= first[doc] + many[doc]
        full = at[ok]
        s = np.zeros(len(full), np.uint64)
        for k in range(words):
            s = _mix(s * np.uint64(0xD6E8FEB86659FD93) + h[full + k] + np.uint64(k + 1))
        sd = doc[full]
        short = np.flatnonzero((many > 0) & (many < words))
        if len(short):
            extra = np.zeros(len(short), np.uint64)
            for k in range(words - 1):
                has = many[short] > k
                extra[has] = _mix(extra[has] * np.uint64(0xD6E8FEB86659FD93) + h[first[short[has]] + k] + np.uint64(k + 1))
            # A short sequence never equals a full shingle.
            s, sd = np.concatenate([s, _mix(extra + np.uint64(0xABCDEF))]), np.concatenate([sd, short])
    order = np.lexsort((s, sd))
    s, sd = s[order], sd[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (sd[1:] != sd[:-1])
    return s[new], np.bincount(sd[new], minlength=len(texts))


def super_minhash(elements: np.ndarray, counts: np.ndarray, slots: int = SLOTS) -> np.ndarray:
    """SuperMinHash signatures (sets x slots, float64) of sets given one after the other; empty sets hold infinity.

    Step j gives every element of the sets that are still open the slot at place j of its own random permutation (a
    Fisher-Yates step) with the value j + fraction. A set closes when its greatest slot is below j: no later step can lower it.
    """
    n = len(counts)
    out = np.full((n, slots), np.inf)
    owner = np.repeat(np.arange(n), counts)
    live, perm = np.arange(len(elements)), None
    for j in range(slots):
        if j:
            closed = out.max(axis=1) < j
            stay = ~closed[owner[live]]
            live = live[stay]
            perm = perm[stay]
        if not len(live):
            break
        with np.errstate(over="ignore"):
            dice = _mix(elements[live] + np.uint64(j + 1) * np.uint64(0x9E3779B97F4A7C15))
        frac = (dice >> np.uint64(32)).astype(np.float64) / 2.0**32
        k = j + ((dice & np.uint64(0xFFFFFFFF)) * np.uint64(slots - j) >> np.uint64(32)).astype(np.int64)
        if j == 0:
            place = k
            # Most sets close after this step; the permutations of the others are built when they are needed.
            own = out.ravel()
            np.minimum.at(own, owner[live] * slots + place, frac)
            closed = out.max(axis=1) < 1
            stay = ~closed[owner[live]]
            live, k = live[stay], k[stay]
            perm = np.tile(np.arange(slots, dtype=np.uint8), (len(live), 1))
            rows = np.arange(len(live))
            perm[rows, k] = 0
            perm[:, 0] = k
            continue
        rows = np.arange(len(live))
        place = perm[rows, k].astype(np.int64)
        perm[rows, k] = perm[:, j]
        perm[:, j] = place
        np.minimum.at(out.ravel(), owner[live] * slots + place, j + frac)
    return out


def band_keys(signatures: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """sets x bands 64-bit keys of ``rows`` slots each; bands take their slots in turn."""
    bits = signatures.view(np.uint64)
    with np.errstate(over="ignore"):
        key = np.full((len(bits), bands), np.uint64(0))
        for b in range(bands):
            for r in range(rows):
                key[:, b] = _mix(key[:, b] * np.uint64(0xD6E8FEB86659FD93) + bits[:, (b * rows + r) % bits.shape[1]] + np.uint64(b + 1))
    return key


def components(edges: DataFrame, tag: str = "components") -> DataFrame:
    """``node, component`` (smallest node reachable) of the undirected ``edges(a, b)``, by alternating star contractions.

    Each round joins a node's larger neighbours, then its smaller ones, to the smallest it sees; rounds are logarithmic in
    the number of nodes. Edges are cut to a table each round. It ends when every node has at most one smaller neighbour and no
    such node has larger ones, as then all parts are stars about their smallest node. One answer a round reaches the driver.
    """
    now = materialise(edges.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), tag)
    while True:
        both = now.select(F.explode(F.array(F.struct(F.col("u").alias("x"), F.col("v").alias("y")), F.struct(F.col("v").alias("x"), F.col("u").alias("y")))).alias("e")).select("e.x", "e.y")
        # A table of its own, so that the join below is between two shuffles, which adaptive execution splits at a hub.
        smaller, larger = F.count_if(F.col("y") < F.col("x")), F.count_if(F.col("y") > F.col("x"))
        least = materialise(both.groupBy("x").agg(F.least(F.min("y"), F.col("x")).alias("m"), ((smaller > 1) | ((smaller == 1) & (larger > 0))).alias("loose")), f"{tag}-least")
        if least.filter("loose").isEmpty():
            return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
        large = both.filter("y > x").join(least, "x").select(F.col("y").alias("u"), F.col("m").alias("v"))
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct(F.col("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").filter("u <> v").distinct()
        now = materialise(small, tag)


class _Sets:
    """Documents of a block: ids, distinct shingle hashes, signature bytes, what they are known to be joined to."""

    def __init__(self, rows: list[tuple]):
        ids, blobs, sigs, roots = zip(*rows)
        self.ids, self.roots = np.array(ids, np.int64), np.array(roots, np.int64)
        self.sets = [np.frombuffer(b, "<u8") for b in blobs]
        self.sig = np.array([np.frombuffer(s, np.uint8) for s in sigs])


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """100 * intersection >= percent * union of two sorted sets."""
    small, large = (a, b) if len(a) <= len(b) else (b, a)
    if 100 * len(small) < percent * len(large):
        return False
    at = np.searchsorted(large, small)
    both = int(np.count_nonzero(large[np.minimum(at, len(large) - 1)] == small))
    return 100 * both >= percent * (len(a) + len(b) - both)


def links_between(x: _Sets, y: _Sets | None, percent: int, sure: float) -> list[tuple[int, int]]:
    """A spanning forest of the links in a block (``y`` None) or between two. Most alike pairs come first; a pair whose ends are
    already joined is not compared, nor one whose signatures agree in less than ``sure`` of their slots."""
    ids = x.ids if y is None else np.concatenate([x.ids, y.ids])
    sets = x.sets if y is None else x.sets + y.sets
    other, shift = (x, 0) if y is None else (y, len(x.ids))
    agree = np.zeros((len(x.ids), len(other.ids)), np.uint8)
    for s in range(x.sig.shape[1]):
        agree += x.sig[:, s, None] == other.sig[None, :, s]
    near = (agree >= sure * x.sig.shape[1]) & (x.roots[:, None] != other.roots[None, :])
    if y is None:
        near = np.triu(near, 1)
    i, j = np.nonzero(near)
    order = np.argsort(-agree[i, j].astype(np.int64), kind="stable")
    first: dict = {}
    root = [first.setdefault(r, v) for v, r in enumerate((x.roots if y is None else np.concatenate([x.roots, y.roots])).tolist())]

    def find(v: int) -> int:
        while root[v] != v:
            root[v] = root[root[v]]
            v = root[v]
        return v

    out = []
    for a, b in zip(i[order].tolist(), (j[order] + shift).tolist()):
        ra, rb = find(a), find(b)
        if ra != rb and linked(sets[a], sets[b], percent):
            root[max(ra, rb)] = min(ra, rb)
            out.append((int(ids[a]), int(ids[b])))
    return out


def near_duplicates(docs: DataFrame, words: int = 4, percent: int = 80, slots: int = 128, bands: int = 32, rows: int = 4, sure: float = 0.5, block: int = BLOCK) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` of every row of ``docs(doc_id, text)``.

    Two documents are linked if their shingle sets overlap in ``percent`` hundredths of their union or more; a component's id is
    its smallest ``doc_id``, and that document is kept. A text without words (null, empty) has no shingles and no link. Rows of
    one ``doc_id`` count as one node each with the same id, so repeated rows share a component. Rows of null ``doc_id`` are left
    out of components of others: they get a null component and are kept.

    With 32 bands of 4 of 128 slots a pair at exactly 0.8 is missed with probability (1 - 0.8^4)^32 = 5e-8, and agrees in less
    than half of its slots with less.
    """
    spark = docs.sparkSession

    def features(batches):
        for b in batches:
            ids, texts = b.column("doc_id").to_pylist(), [t or "" for t in b.column("text").to_pylist()]
            for at, upto in spans(texts):
                s, n = shingle_sets(texts[at:upto], words)
                sig = super_minhash(s, n, slots)
                keys = band_keys(sig, bands, rows).view(np.int64)
                edge = np.concatenate([[0], np.cumsum(n)])
                digest = [digest_of(s[edge[i] : edge[i + 1]]) if n[i] else None for i in range(upto - at)]
                with np.errstate(over="ignore"):
                    short = (_mix(sig.view(np.uint64)) & np.uint64(255)).astype(np.uint8)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids[at:upto], pa.int64()), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array([k if m else None for k, m in zip(keys, n)], pa.list_(pa.int64())), pa.array([x.tobytes() if m else None for x, m in zip(short, n)], pa.binary())],
                    names=["doc_id", "n_shingles", "digest", "bands", "sig"],
                )

    told = materialise(docs.select("doc_id", "text").mapInArrow(tidy(features, holds_model=False), "doc_id long, n_shingles long, digest binary, bands array<long>, sig binary"), "shingles")
    # Equal sets: one representative, the smallest id.
    alike = told.filter("digest is not null and doc_id is not null")
    reps = materialise(alike.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.first("bands").alias("bands"), F.first("sig").alias("sig")), "distinct-sets")
    bands_of = reps.select("rep", F.posexplode("bands").alias("band", "key")).select("rep", F.xxhash64("band", "key").alias("key"))
    full = bands_of.groupBy("key").agg(F.min("rep").alias("hub"), F.count("*").alias("n")).filter("n > 1")
    stars = bands_of.join(full, "key").filter("rep > hub").select(F.col("hub").alias("a"), F.col("rep").alias("b"))
    groups = materialise(components(stars, "candidate-edges"), "candidates")

    # Blocks of bounded size in each candidate group.
    sizes = materialise(groups.groupBy("component").agg(F.count("*").alias("size")), "candidate-sizes")
    n_blocks = F.ceil(F.col("size") / block).cast("int")
    dealt = groups.join(sizes, "component").select(F.col("node").alias("rep"), "component", n_blocks.alias("blocks"), F.pmod(F.xxhash64(F.col("node"), F.lit(9)), n_blocks).cast("int").alias("block"))
    members = materialise(dealt.join(reps.select("rep", "digest", "sig"), "rep"), "members")

    def sets(batches):
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            for at, upto in spans(texts):
                s, n = shingle_sets(texts[at:upto], words)
                edge = np.concatenate([[0], np.cumsum(n)])
                own = [s[edge[i] : edge[i + 1]] for i in range(len(n))]
                # Rows of one id may hold different texts, of which each has its own member.
                same = pa.array([digest_of(x) == d for x, d in zip(own, b.column("digest").slice(at, upto - at).to_pylist())])
                blobs = pa.array([x.astype("<u8").tobytes() for x in own], pa.binary())
                names = ["rep", "component", "blocks", "block", "sig"]
                yield pa.RecordBatch.from_arrays([*(b.column(c).slice(at, upto - at) for c in names), blobs], names=[*names, "shingles"]).filter(same)

    whole = docs.select(F.col("doc_id").alias("rep"), "text").join(members, "rep").select("rep", "text", "component", "blocks", "block", "sig", "digest")
    ready = materialise(whole.mapInArrow(tidy(sets, holds_model=False), "rep long, component long, blocks int, block int, sig binary, shingles binary"), "member-sets")

    def compare(key, table):
        rows = list(zip(*(table.column(c).to_pylist() for c in ("rep", "shingles", "sig", "root", "block"))))
        i, j = key[1].as_py(), key[2].as_py()
        x = [r[:4] for r in rows if i == j or r[4] == i]
        y = [r[:4] for r in rows if i != j and r[4] == j]
        found = links_between(_Sets(x), _Sets(y) if y else None, percent, sure) if x and (y or i == j) else []
        return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})

    met = ["component", "i", "j", "rep", "block", "sig", "shingles", "root"]
    one = ready.withColumn("root", F.col("rep"))
    pivots = one.filter((F.col("block") == 0) & (F.col("blocks") > 1) & (F.pmod(F.xxhash64(F.col("rep"), F.lit(17)), F.lit(block)) < PIVOTS))
    own = one.withColumn("i", F.col("block")).withColumn("j", F.col("block")).select(met)
    own = own.unionByName(pivots.withColumn("i", F.explode(F.sequence(F.lit(1), F.col("blocks") - 1))).withColumn("j", F.col("i")).select(met))
    links = materialise(own.groupBy("component", "i", "j").applyInArrow(compare, "a long, b long"), "links")
    if not sizes.filter(F.col("size") > block).isEmpty():
        # Large components: what is outside the main part meets all, the main part does not meet itself.
        known = components(links, "block-links").select(F.col("node").alias("rep"), F.col("component").alias("root"))
        inside = materialise(dealt.filter("blocks > 1").select("rep", "component").join(known, "rep", "left").withColumn("root", F.coalesce("root", "rep")), "inside")
        per = inside.groupBy("component", "root").agg(F.count("*").alias("c")).groupBy("component")
        split = per.agg(F.max_by("root", F.struct(F.col("c"), -F.col("root"))).alias("main"), F.sum("c").alias("n"), F.max("c").alias("most"), F.count("*").alias("roots")).filter("roots > 1")
        split = materialise(split.select("component", "main", F.ceil((F.col("n") - F.col("most")) / block).cast("int").alias("rest"), F.ceil(F.col("most") / block).cast("int").alias("mains")), "split")
        out, turn = F.col("root") != F.col("main"), F.xxhash64(F.col("rep"), F.lit(23))
        dealt = inside.join(split, "component").select(
            "rep", "root", F.when(out, F.pmod(turn, F.col("rest"))).otherwise(F.col("rest") + F.pmod(turn, F.col("mains"))).cast("int").alias("block"),
            F.when(out, F.sequence(F.lit(0), F.col("rest") + F.col("mains") - 1)).otherwise(F.sequence(F.lit(0), F.col("rest") - 1)).alias("partners"),
        )
        cross = ready.drop("block", "blocks").join(dealt, "rep").withColumn("with", F.explode("partners"))
        cross = cross.withColumn("i", F.least("block", "with")).withColumn("j", F.greatest("block", "with")).select(met)
        links = links.unionByName(cross.groupBy("component", "i", "j").applyInArrow(compare, "a long, b long"))
    joined = components(links, "links")
    rep_of = reps.select("digest", "rep").join(joined, F.col("rep") == F.col("node"), "left").select("digest", F.coalesce("component", "rep").alias("root"))
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id"))
    out = told.select("doc_id", "n_shingles", "digest").join(rep_of, "digest", "left").select("doc_id", "n_shingles", component.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
