"""Exact top-k inner-product search by ball-tree branch and bound over shards.

Vectors become integers ``floor(scale * x)``; scores are exact integer inner products. Each shard of a bounded number of
vectors is stored with its ball tree. For a query the nodes are met in the order of their upper bound, inner product with the
centre plus norm times radius, and the search of a shard ends when no bound reaches the current k-th score. Shards stay where
they are: the queries come to them in waves of a bounded number of bytes. A wave first meets one shard in sixteen, and takes
the k-th scores found there to the others; a task carries its k-th scores on from shard to shard.
"""

from __future__ import annotations

import io

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import fresh_path, materialise

LEAF = 64
EXACT = float(1 << 52)


def ball_tree(x: np.ndarray, leaf: int = LEAF):
    """Order of rows and nodes ``(start, stop, left, right, centre, radius)``; children follow their parent, 0 is the root."""
    order = np.arange(len(x))
    nodes: list[list] = []

    def build(start: int, stop: int) -> int:
        me = len(nodes)
        rows = x[order[start:stop]]
        centre = rows.mean(axis=0)
        gap = np.sqrt(((rows - centre) ** 2).sum(axis=1))
        nodes.append([start, stop, -1, -1, centre, float(gap.max(initial=0.0))])
        if stop - start > leaf and nodes[me][5] > 0:
            far = rows[gap.argmax()]
            other = rows[((rows - far) ** 2).sum(axis=1).argmax()]
            side = (rows @ (other - far)).argsort(kind="stable")  # split at the median of the direction between two far points
            order[start:stop] = order[start:stop][side]
            mid = (start + stop) // 2
            nodes[me][2] = build(start, mid)
            nodes[me][3] = build(mid, stop)
        return me

    if len(x):
        build(0, len(x))
    return order, nodes


class Shard:
    """Vectors of one length (as integers in float64, exact below 2^52) with their ids and tree."""

    PARTS = ("ids", "x", "left", "right", "start", "stop", "centre", "radius")

    def __init__(self, **parts: np.ndarray):
        self.__dict__.update(parts)

    @staticmethod
    def build(ids: np.ndarray, x: np.ndarray) -> "Shard":
        order, nodes = ball_tree(x)
        column = lambda i: np.array([n[i] for n in nodes], np.int64)
        return Shard(
            ids=ids[order], x=x[order], left=column(2), right=column(3), start=column(0), stop=column(1),
            centre=np.array([n[4] for n in nodes]).reshape(len(nodes), x.shape[1]), radius=np.array([n[5] for n in nodes]),
        )

    def dump(self) -> bytes:
        return _pack(**{n: getattr(self, n) for n in self.PARTS})

    @staticmethod
    def load(raw: bytes) -> "Shard":
        return Shard(**_unpack(raw))

    def scores(self, q: np.ndarray, rows: slice) -> np.ndarray:
        x = self.x[rows]
        if x.size and q.size and np.abs(x).max() * np.abs(q).max() * x.shape[1] >= EXACT:
            return np.array([[sum(int(a) * int(b) for a, b in zip(u, v)) for v in x] for u in q], dtype=object)
        return (q @ x.T).astype(np.int64)

    def search(self, qids: np.ndarray, q: np.ndarray, floor: np.ndarray, k: int):
        """Per query a sorted list of at most k (-score, id) that may belong to its k best. ``floor``: scores to reach."""
        best: list[list] = [[] for _ in qids]
        if not len(self.ids) or not len(q):
            return best, 0
        norm = np.sqrt((q**2).sum(axis=1))
        bound = q @ self.centre.T + norm[:, None] * self.radius
        bound += 1e-9 * np.abs(bound) + 1e-6 * (1 + norm[:, None])  # float error of the bound only
        floor, met = floor.astype(object) if floor.dtype == object else floor.copy(), 0
        # Descend level by level: a node is open for the queries whose bound reaches their floor.
        alive, leaves = {0: np.arange(len(q))}, []
        while alive:
            nxt = {}
            for node, who in alive.items():
                who = who[bound[who, node] >= floor[who]]
                if not len(who):
                    continue
                if self.left[node] < 0:
                    leaves.append((node, who))
                else:
                    nxt[self.left[node]] = nxt[self.right[node]] = who
            alive = nxt
        if not leaves:
            return best, 0
        names = np.array([n for n, _ in leaves])
        rank = np.full((len(q), len(names)), -np.inf)
        for i, (n, who) in enumerate(leaves):
            rank[who, i] = bound[who, n]
        turn = np.argsort(-rank, axis=1, kind="stable")
        active = np.arange(len(q))
        for t in range(len(names)):
            pick = turn[active, t]
            go = rank[active, pick] >= floor[active]
            active, pick = active[go], pick[go]
            if not len(active):
                break
            for leaf in np.unique(pick):
                who = active[pick == leaf]
                rows = slice(self.start[names[leaf]], self.stop[names[leaf]])
                got, ids = self.scores(q[who], rows), self.ids[rows]
                met += got.size
                for i, line in zip(who, got):
                    ok = (line >= floor[i]) & (ids != qids[i])
                    if ok.any():
                        mine = sorted(best[i] + [(-int(s), int(v)) for s, v in zip(line[ok], ids[ok])])[:k]
                        best[i] = mine
                        if len(mine) == k:
                            floor[i] = max(floor[i], -mine[-1][0])
        return best, met


def _pack(**arrays: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.savez(out, **arrays)
    return out.getvalue()


def _unpack(raw: bytes) -> dict[str, np.ndarray]:
    with np.load(io.BytesIO(raw)) as z:
        return {n: z[n] for n in z.files}


def _blocks(size: int, scale: int, tree: bool):
    """Rows (vec_id, embedding) to packed blocks of at most ``size`` vectors of one length, as shards with their trees or bare."""

    def run(batches):
        held, part, seq = {}, TaskContext.get().partitionId(), 0

        def flush(dim):
            nonlocal seq
            mine = held.pop(dim)
            ids, x = np.array([i for i, _ in mine], np.int64), np.floor(np.array([v for _, v in mine], dtype=np.float64).reshape(len(mine), dim) * scale)
            raw, seq = Shard.build(ids, x).dump() if tree else _pack(ids=ids, x=x), seq + 1
            return pa.RecordBatch.from_pydict({"dim": pa.array([dim], pa.int32()), "n": pa.array([len(mine)], pa.int32()), "part": pa.array([part], pa.int32()), "seq": pa.array([seq], pa.int32()), "payload": pa.array([raw], pa.binary())})

        for b in batches:
            for i, v in zip(b.column("vec_id").to_pylist(), b.column("embedding").to_pylist()):
                mine = held.setdefault(len(v), [])
                mine.append((i, v))
                if len(mine) >= size:
                    yield flush(len(v))
        for dim in list(held):
            yield flush(dim)

    return run


BLOCK = "dim int, n int, part int, seq int, payload binary"
FOUND = "query_id long, vec_id long, score long"


def _search(wave, k: int):
    """Shards of a task against the queries of a wave; at the end the k best of each query in the task's shards."""

    def run(batches):
        blocks = wave.value
        best = [[[] for _ in ids] for _, ids, _, _ in blocks]
        floors = [low.copy() for _, _, _, low in blocks]
        for b in batches:
            for dim, raw in zip(b.column("dim").to_pylist(), b.column("payload").to_pylist()):
                shard = None
                for (of, ids, x, _), held, floor in zip(blocks, best, floors):
                    if of != dim:
                        continue
                    shard = shard or Shard.load(raw)
                    for i, new in enumerate(shard.search(ids, x, floor, k)[0]):
                        if new:
                            held[i] = sorted(held[i] + new)[:k]
                            if len(held[i]) == k:
                                floor[i] = max(floor[i], -held[i][-1][0])
        for (_, ids, _, _), held in zip(blocks, best):
            rows = [(int(i), v, -s) for i, mine in zip(ids, held) for s, v in mine]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names=["query_id", "vec_id", "score"])

    return run


def top_inner_products(vectors: DataFrame, k: int = 5, every: int = 50, scale: int = 256, shard_rows: int = 4096, query_rows: int = 1024, wave_bytes: int = 32 << 20) -> DataFrame:
    """The ``k`` highest integer inner products of each query with the other rows: ``query_id, rank, vec_id, score``.

    Queries are the rows of ``vectors(vec_id, embedding)`` whose ``vec_id`` is divisible by ``every``; all rows are candidates
    but those with the query's own id. Ties go to the smaller ``vec_id``. Vectors that are null, hold null or non-finite
    components, or have a null id take no part; vectors meet only vectors of their own length. A repeated row counts as often
    as it occurs. The driver and each task hold one wave of queries, about ``wave_bytes`` and one block at most.
    """
    spark = vectors.sparkSession
    ok = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & F.forall("embedding", lambda c: F.coalesce(~F.isnan(c) & (F.abs(c) < float("inf")), F.lit(False)))
    clean = vectors.filter(ok).select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = materialise(clean.repartition(parts, F.xxhash64("vec_id")), "vectors")
    shards = materialise(dealt.mapInArrow(_blocks(shard_rows, scale, True), BLOCK), "vector-shards")
    queries = materialise(dealt.filter(F.col("vec_id") % every == 0).coalesce(max(1, parts // 4)).mapInArrow(_blocks(query_rows, scale, False), BLOCK), "vector-queries")
    # A slim row per block of queries, in waves of consecutive blocks.
    before = Window.orderBy("part", "seq").rowsBetween(Window.unboundedPreceding, -1)
    weight = F.greatest(F.lit(1), F.col("n") * F.col("dim").cast("long") * 8)
    waves = materialise(queries.select("part", "seq", F.floor(F.coalesce(F.sum(weight).over(before), F.lit(0)) / wave_bytes).alias("wave")), "vector-waves")
    pilot, paths = F.pmod(F.xxhash64("part", "seq"), F.lit(16)) == 0, []
    for w in range((waves.agg(F.max("wave")).first()[0] or 0) + 1):
        rows = queries.join(waves.filter(F.col("wave") == w), ["part", "seq"]).select("dim", "payload").collect()  # one wave
        blocks = [(r.dim, z["ids"], z["x"], np.full(len(z["ids"]), np.iinfo(np.int64).min)) for r in rows for z in [_unpack(r.payload)]]
        for mine in (pilot, ~pilot):
            wave, path = spark.sparkContext.broadcast(blocks), fresh_path(spark, "vector-found")
            _best(shards.filter(mine).select("dim", "payload").mapInArrow(_search(wave, k), FOUND), k).drop("rank").write.parquet(path)
            wave.unpersist()
            paths.append(path)
            if mine is pilot:
                kth = {r.query_id: r.kth for r in spark.read.schema(FOUND).parquet(path).groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("kth")).filter(F.col("n") >= k).collect()}  # one wave
                for _, ids, _, low in blocks:
                    low[:] = [kth.get(int(i), low[n]) for n, i in enumerate(ids)]
    return _best(spark.read.schema(FOUND).parquet(*paths), k).select("query_id", "rank", "vec_id", "score")


def _best(found: DataFrame, k: int) -> DataFrame:
    place = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(place)).filter(F.col("rank") <= k)
