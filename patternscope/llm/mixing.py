"""Mixing sources to target weights by Sainte-Laguë apportionment of equal-token blocks.

Each source is split by a seeded hash into shards of a bounded number of documents; a shard is a seeded stream of its words cut
into blocks of equal size. Highest quotients give every source, and then every shard of it, an integer number of blocks; a
seeded systematic draw says which blocks of the shard are taken once more than the others. All of it is closed form: no
block is ever a row. Shards get their blocks in two steps, groups of shards on the driver (at most ``FAN`` a source) and the
shards of a group on the executors.
"""

from __future__ import annotations

import heapq
import math

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import materialise

WORD = r"[^\x20\x09-\x0D]+"
#: The weights of the sources in code-point order, repeating.
CYCLE = (3.0, 1.0, 2.0)
#: Groups of shards a source, at most.
FAN = 256


def sainte_lague(weights: list[float], seats: int, caps: list[int]) -> list[int]:
    """Seats by the highest quotients ``weight / (2 * seats + 1)``, never above ``caps``; ties go to the earlier party."""
    total = sum(weights)
    seats = min(seats, sum(c for c, w in zip(caps, weights) if w > 0))
    if total <= 0 or seats <= 0:
        return [0] * len(weights)
    # Rounding at any divisor is the method's result for its own number of seats; quotients then add or take back the rest.
    got = [min(c, int(w * seats / total + 0.5)) if w > 0 else 0 for w, c in zip(weights, caps)]
    missing = seats - sum(got)
    if missing > 0:
        heap = [(-w / (2 * g + 1), i) for i, (w, g, c) in enumerate(zip(weights, got, caps)) if w > 0 and g < c]
        heapq.heapify(heap)
        for _ in range(missing):
            _, i = heapq.heappop(heap)
            got[i] += 1
            if got[i] < caps[i]:
                heapq.heappush(heap, (-weights[i] / (2 * got[i] + 1), i))
    elif missing < 0:
        heap = [(w / (2 * g - 1), -i) for i, (w, g) in enumerate(zip(weights, got)) if g > 0]
        heapq.heapify(heap)
        for _ in range(-missing):
            _, i = heapq.heappop(heap)
            got[-i] -= 1
            if got[-i]:
                heapq.heappush(heap, (weights[-i] / (2 * got[-i] - 1), i))
    return got


def capped_targets(sizes: list[int], weights: list[float], total: float, most: float) -> list[float]:
    """Shares of ``total`` by weight, each at most ``most`` times its size, the excess shared again by weight."""
    out, free, left = [0.0] * len(sizes), [i for i, s in enumerate(sizes) if s > 0], total
    while free:
        unit = left / sum(weights[i] for i in free)
        over = [i for i in free if weights[i] * unit > most * sizes[i]]
        if not over:
            for i in free:
                out[i] = weights[i] * unit
            break
        for i in over:
            out[i] = most * sizes[i]
            left -= out[i]
        free = [i for i in free if i not in set(over)]
    return out


def mix(docs: DataFrame, cycle: tuple[float, ...] = CYCLE, share: float = 1.5, most: int = 2, block_words: int = 64, shard_docs: int = 5_000, seed: int = 11) -> DataFrame:
    """Words to take of each row of ``docs(doc_id, text, source)``: ``doc_id, size, source, source_size, target, taken``.

    The size of a row is its number of words (null text: 0). Sources weigh ``cycle`` in code-point order, null last, and share
    ``share`` times all words; none gets more than ``most`` times its own. A row takes between 0 and ``most`` times its size.
    Empty sources have target 0. Repeated rows count as often as they occur. The result depends on the rows and the seed only.
    """
    spark = docs.sparkSession
    sized = materialise(docs.select("doc_id", "source", F.regexp_count(F.coalesce("text", F.lit("")), F.lit(WORD)).cast("long").alias("size")), "mix-sizes")
    found = sized.groupBy("source").agg(F.sum("size").alias("words"), F.count("*").alias("docs")).collect()  # one row per source
    found.sort(key=lambda r: (r.source is None, r.source or ""))
    words = [r.words for r in found]
    weights = [cycle[i % len(cycle)] for i in range(len(found))]
    targets = capped_targets(words, weights, share * sum(words), most)
    # Blocks small enough that the smallest source still has a few hundred.
    block = max(1, min([block_words, *(w // 256 for w in words if w > 0)]))
    shards = [max(1, math.ceil(r.docs / shard_docs)) for r in found]
    sources = spark.createDataFrame(
        [(i, r.source, w, float(t), n) for i, (r, w, t, n) in enumerate(zip(found, words, targets, shards))] or [(-1, None, 0, 0.0, 1)],
        "source_no int, name string, source_size long, target double, shards int",
    )
    key = F.xxhash64(F.lit(seed), "doc_id", "size")
    # The two small tables hold a row per source and per few thousand documents of one; Spark broadcasts them while they are small.
    placed = sized.join(sources, F.col("source").eqNullSafe(F.col("name"))).drop("name").withColumn("shard", F.pmod(key, F.col("shards")).cast("int"))
    placed = placed.withColumn("turn", F.xxhash64(F.lit(seed + 1), "doc_id", "size"))
    group = F.pmod("shard", F.lit(FAN)).cast("int").alias("group")
    totals = placed.groupBy("source_no", "shard").agg(F.sum("size").alias("words")).filter("words > 0").select("source_no", "shard", group, "words", F.ceil(F.col("words") / block).alias("blocks"))
    totals = materialise(totals, "mix-shards")
    groups = totals.groupBy("source_no", "group").agg(F.sum("words").alias("words"), F.sum("blocks").alias("blocks")).orderBy("source_no", "group").collect()  # FAN rows a source

    of_source = sainte_lague(targets, round(sum(targets) / block), [most * -(-w // block) for w in words])
    quotas = []
    for i, quota in enumerate(of_source):
        mine = [r for r in groups if r.source_no == i]
        quotas += [(i, r.group, q) for r, q in zip(mine, sainte_lague([float(r.words) for r in mine], quota, [most * r.blocks for r in mine]))]

    def share(shards: pa.Table) -> pa.Table:
        rows = sorted(zip(*(shards.column(c).to_pylist() for c in ("shard", "words", "blocks"))))
        got = sainte_lague([float(w) for _, w, _ in rows], shards.column("quota")[0].as_py(), [most * n for _, _, n in rows])
        out = [(s, n, q // n, q % n) for (s, _, n), q in zip(rows, got)]
        types = {"shard": pa.int32(), "blocks": pa.int64(), "whole": pa.int64(), "extra": pa.int64()}
        return pa.table({"source_no": shards.column("source_no"), **{n: pa.array(c, t) for (n, t), c in zip(types.items(), zip(*out))}})

    of_group = spark.createDataFrame(quotas or [(-1, 0, 0)], "source_no int, group int, quota long")
    quota = totals.join(of_group, ["source_no", "group"]).groupBy("source_no", "group").applyInArrow(share, "source_no int, shard int, blocks long, whole long, extra long")

    stream = Window.partitionBy("source_no", "shard").orderBy("turn", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    rows = placed.withColumn("end", F.sum("size").over(stream)).join(quota, ["source_no", "shard"], "left")
    b, n, extra = F.lit(block), F.col("blocks"), F.col("extra")
    offset = F.pmod(F.xxhash64(F.lit(seed + 2), "source_no", "shard"), n)

    def drawn(k):
        """How many of the first k blocks the draw takes; n of them hold `extra`."""
        return F.expr("0") + ((k * extra + offset) - F.pmod(k * extra + offset, n)) / n

    def words_before(x):
        k = (x - F.pmod(x, b)) / b
        return drawn(k) * b + (drawn(k + 1) - drawn(k)) * F.pmod(x, b)

    taken = F.coalesce(F.col("whole") * F.col("size") + words_before(F.col("end")) - words_before(F.col("end") - F.col("size")), F.lit(0))
    return rows.select("doc_id", "size", "source", "source_size", "target", F.round(taken).cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, seed: int = 11, **options) -> DataFrame:
    """``docs`` repeated 0 to ``most`` times by the mix, whole documents: the part of a document that the mix takes beyond whole
    copies is rounded by a seeded draw of that probability. Columns as given; rows without words go as often as not taken: once.
    """
    most = options.get("most", 2)
    plan = mix(docs, seed=seed, **options)
    dice = F.pmod(F.xxhash64(F.lit(seed + 3), "doc_id", "size"), F.lit(1 << 20)) / float(1 << 20)
    copies = F.when(F.col("size") == 0, 1).otherwise(F.least(F.lit(most), F.floor(F.col("taken") / F.col("size") + dice))).cast("int")
    # Repeated ids: each row of an id gets the number of copies of one of its rows, so every row is joined once.
    per_doc = plan.groupBy(F.col("doc_id").alias("key")).agg(F.max(copies).alias("copies"))
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"))
    repeated = rows.join(per_doc, F.col("row.doc_id").eqNullSafe(F.col("key"))).select("row", F.explode(F.array_repeat(F.lit(1), F.col("copies"))))
    return repeated.select("row.*")
