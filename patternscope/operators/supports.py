"""Supports of patterns: coverage histograms, density and its variants, image-based and fractional supports, independent sets."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import density as D
from ..graph import PropertyGraph
from ..pattern import Pattern, automorphisms, shape
from ..plans.components import components
from ..plans.match import pattern_embeddings, shape_embeddings
from ..plans.scratch import cut, passing
from .evaluate import BITS, candidate_domains, domains_of, exact_domains, reach_of, swept_bits


def coverage_histogram(emb: DataFrame, key: str, n: int) -> DataFrame:
    """``key, mask, cnt``: per pattern the number of data vertices by the set of roles they play. OR is idempotent, so images
    need no distinct; one shuffle on (key, v) after partial OR, one small one on (key, mask)."""
    roles = F.explode(F.array(*(F.struct(F.col(f"u{i}").alias("v"), F.lit(1 << i).alias("bit")) for i in range(n)))).alias("r")
    per_vertex = emb.select(key, roles).groupBy(key, F.col("r.v").alias("v")).agg(F.bit_or("r.bit").alias("mask"))
    return per_vertex.groupBy(key, "mask").agg(F.count("*").alias("cnt"))


def coverage_sizes(hist: DataFrame, key: str, n: int) -> DataFrame:
    """``key, u_mask, f, size`` for every non-empty group of positions; 2^n - 1 of them, a broadcast table."""
    subsets = F.explode(F.sequence(F.lit(1), F.lit((1 << n) - 1))).alias("u_mask")
    return hist.select(key, "mask", "cnt", subsets).filter(F.col("mask").bitwiseAND(F.col("u_mask")) != 0).groupBy(key, "u_mask").agg(F.sum("cnt").alias("f"), F.max(F.bit_count("u_mask")).cast("int").alias("size"))


def density_table(cov: DataFrame, key: str) -> DataFrame:
    """``key, min_image, density, rho_num, rho_den`` from coverage sizes."""
    least = F.min(F.struct((F.col("f") / F.col("size")).alias("r"), F.col("size"), F.col("f")))
    out = cov.groupBy(key).agg(least.alias("w"), F.min(F.when(F.col("size") == 1, F.col("f"))).alias("min_image"))
    return out.select(key, "min_image", F.floor(F.col("w.f") / F.col("w.size")).cast("long").alias("density"), F.col("w.f").alias("rho_num"), F.col("w.size").cast("long").alias("rho_den"))


def shape_supports(g: PropertyGraph, name: str) -> DataFrame:
    """``labels, embeddings, min_image, density, rho_num, rho_den`` of every labelling of a shape, in one plan."""
    p = shape(name)
    emb = shape_embeddings(g, p)
    counts = emb.groupBy("labels").agg(F.count("*").alias("embeddings"))
    return counts.join(density_table(coverage_sizes(coverage_histogram(emb, "labels", p.n), "labels", p.n), "labels"), "labels")


def _orbit_masks(p: Pattern):
    """Per position the mask of its orbit under the automorphisms that the labels allow, as columns of ``l`` (split labels)."""
    out = []
    for v in range(p.n):
        mask = F.lit(1 << v)
        for a in automorphisms(p):
            same = F.lit(True)
            for w in range(p.n):
                if a[w] != w:
                    same = same & (F.col("l")[w] == F.col("l")[a[w]])
            mask = mask.bitwiseOR(F.when(same, F.lit(1 << a[v])).otherwise(0))
        out.append(mask)
    return out


def shape_variants(g: PropertyGraph, name: str) -> DataFrame:
    """``labels, full, average, full_set, orbit_weighted, singleton``: the measure and its variants on the same patterns."""
    p = shape(name)
    cov = coverage_sizes(coverage_histogram(shape_embeddings(g, p), "labels", p.n), "labels", p.n)
    base = cov.groupBy("labels").agg(
        F.floor(F.min(F.col("f") / F.col("size"))).cast("long").alias("full"), F.round(F.avg(F.col("f") / F.col("size")), 6).alias("average"),
        F.round(F.max(F.when(F.col("size") == p.n, F.col("f"))) / p.n, 6).alias("full_set"), F.min(F.when(F.col("size") == 1, F.col("f"))).alias("singleton"),
    )
    orbit = base.select("labels", F.split("labels", r"\|").alias("l")).select("labels", F.explode(F.array(*_orbit_masks(p))).alias("u_mask"))
    weighted = orbit.join(cov, ["labels", "u_mask"]).groupBy("labels").agg(F.round(F.sum(F.col("f") / F.col("size")) / p.n, 6).alias("orbit_weighted"))
    return base.join(weighted, "labels").select("labels", "full", "average", "full_set", "orbit_weighted", "singleton")


def image_table(emb: DataFrame, key: str, n: int) -> DataFrame:
    """``key, u, v`` distinct."""
    return emb.select(key, F.posexplode(F.array(*(f"u{i}" for i in range(n)))).alias("u", "v")).distinct()


def shape_images(g: PropertyGraph, name: str) -> DataFrame:
    p = shape(name)
    return image_table(shape_embeddings(g, p), "labels", p.n).groupBy("labels", "u").agg(F.count("*").alias("size"))


def fractional_table(g: PropertyGraph, img: DataFrame, key: str, arcs: DataFrame, weights: str = "label") -> DataFrame:
    """``key, fractional``: every image vertex scores the worst, over its pattern neighbours, of its share of their images.
    ``arcs(u, x)``, where patterns differ with ``key``: the pattern's edges both ways."""
    near = img.join(F.broadcast(arcs), [c for c in (key, "u") if c in arcs.columns]).join(g.adj.select(F.col("src").alias("v"), F.col("src_label").alias("lab"), F.col("dst").alias("y")), "v")
    near = near.join(img.select(key, F.col("u").alias("x"), F.col("v").alias("y")), [key, "x", "y"])
    if weights == "label":
        profile = g.label_profile().select(F.col("v").alias("y"), F.col("near").alias("lab"), F.col("cnt").alias("w"))
        near = near.join(profile, ["y", "lab"])
    else:
        near = near.withColumn("w", F.count("*").over(Window.partitionBy(key, "u", "x", "y")))
    share = near.groupBy(key, "u", "v", "x").agg(F.least(F.lit(1.0), F.sum(1 / F.col("w"))).alias("s")).groupBy(key, "u", "v").agg(F.min("s").alias("s"))
    return share.groupBy(key, "u").agg(F.sum("s").alias("s")).groupBy(key).agg(F.round(F.min("s"), 6).alias("fractional"))


def shape_fractional(g: PropertyGraph, name: str) -> DataFrame:
    """``labels, fractional_label, fractional_image``."""
    p = shape(name)
    img = image_table(shape_embeddings(g, p), "labels", p.n)
    arcs = img.sparkSession.createDataFrame([(a, b) for a in range(p.n) for b in p.neighbours[a]], "u int, x int")
    a = fractional_table(g, img, "labels", arcs, "label").withColumnRenamed("fractional", "fractional_label")
    return a.join(fractional_table(g, img, "labels", arcs, "image").withColumnRenamed("fractional", "fractional_image"), "labels")


def shape_merged_image(g: PropertyGraph, name: str) -> DataFrame:
    """``labels, merged``: the least number of distinct image sets of an orbit."""
    p = shape(name)
    emb = shape_embeddings(g, p).withColumn("l", F.split("labels", r"\|"))
    sets = emb.select("labels", F.array(*(f"u{i}" for i in range(p.n))).alias("img"), F.explode(F.array(*_orbit_masks(p))).alias("orbit"))
    members = F.filter("img", lambda x, i: F.shiftright(F.col("orbit").cast("long"), 0).bitwiseAND(F.pow(F.lit(2.0), i).cast("long")) != 0)
    return sets.select("labels", "orbit", F.array_sort(members).alias("s")).groupBy("labels", "orbit").agg(F.count_distinct("s").alias("n")).groupBy("labels").agg(F.min("n").alias("merged"))


def histograms(g: PropertyGraph, patterns: list[Pattern]) -> list[dict[int, int]]:
    """Coverage histogram of each pattern; one job for all patterns that share an unlabelled edge list. At most 2^n rows of a
    pattern reach the driver."""
    out: list[dict[int, int]] = [{} for _ in patterns]
    for places in _by_shape(patterns):
        emb = pattern_embeddings(g, [patterns[i] for i in places])
        for r in coverage_histogram(emb, "pattern_id", patterns[places[0]].n).collect():
            out[places[r.pattern_id]][r.mask] = r.cnt
    return out


def density_of(hist: dict[int, int], p: Pattern, level: str = "orbit", solver: str = "subsets", separable: bool = True) -> int:
    """Support from a histogram at vertex or orbit level, by one of the solvers."""
    if not hist:
        return 0
    if level == "vertex":
        return D.density_support(hist, [1] * p.n, solver, separable)
    return D.density_support(D.orbit_histogram(hist, p.orbits), [len(o) for o in p.orbits], solver, separable)


def variants_of(hist: dict[int, int], p: Pattern) -> dict[str, float]:
    """The measure and its variants from one histogram: full, mean over all groups of vertices, whole vertex set, singletons."""
    f = {u: D.coverage(hist, u) for u in range(1, 1 << p.n)}
    mean = sum(c / u.bit_count() for u, c in f.items()) / len(f)
    return {"full": float(density_of(hist, p)), "average": mean, "full_set": f[(1 << p.n) - 1] / p.n, "singleton": float(min_image_of(hist, p))}


def min_image_of(hist: dict[int, int], p: Pattern) -> int:
    return min((D.coverage(hist, 1 << v) for v in range(p.n)), default=0) if hist else 0


def _by_shape(patterns: list[Pattern]):
    """Places of the patterns that share an unlabelled edge list."""
    groups: dict = {}
    for i, p in enumerate(patterns):
        groups.setdefault((p.n, p.edges), []).append(i)
    return groups.values()


def embedding_items(g: PropertyGraph, patterns: list[Pattern], conflict: str = "vertex", keys: dict[int, int] | None = None, only: DataFrame | None = None) -> DataFrame:
    """``pid, items``: what an embedding occupies, once each. Vertices sorted ('vertex'), data edges sorted ('edge'), or the
    image of each role in order ('harmful'). ``keys``: by pattern the role whose image is the column ``key`` (null for the others);
    ``only(pid, v)``: the images of that role that count, the patterns then being stars about it."""
    out = None
    for places in _by_shape(patterns):
        p = patterns[places[0]]
        # A chain through a star of three or more begins at its centre.
        emb = pattern_embeddings(g, [patterns[i] for i in places], only.filter(F.col("pid").isin(places)) if only is not None and p.n > 2 else None)
        if conflict == "edge":
            item = F.array_sort(F.array(*(F.concat_ws("-", F.least(f"u{a}", f"u{b}"), F.greatest(f"u{a}", f"u{b}")) for a, b in sorted(p.edges))))
        else:
            item = F.array(*(F.col(f"u{v}").cast("string") for v in range(p.n)))
            item = F.array_sort(item) if conflict == "vertex" else item
        at = F.array(*(F.lit(i) for i in places))[F.col("pattern_id")].alias("pid")
        rows = emb.select(at, item.alias("items"))
        if keys is not None:
            role = F.array(*(F.lit(keys.get(i, -1)) for i in places))[F.col("pattern_id")]
            rows = emb.select(at, item.alias("items"), F.get(F.array(*(f"u{v}" for v in range(p.n))), role).alias("key"))
        if only is not None:
            rows = rows.join(only.select("pid", F.col("v").alias("key")), ["pid", "key"], "left_semi").select("pid", "items", "key")
        out = rows.distinct() if out is None else out.unionByName(rows.distinct())
    return out


def _key_roles(g: PropertyGraph, patterns: list[Pattern]) -> dict[int, int]:
    """By pattern the role of a label of its own with far fewer vertices than every other role has, where there is one."""
    many = {(r.label, r.near): r.n for r in g.label_profile().groupBy("label", "near").agg(F.count("*").alias("n")).collect()}  # a row per label pair
    out = {}
    for i, p in enumerate(patterns):
        size = [min(many.get((p.labels[u], p.labels[w]), 0) for w in p.neighbours[u]) for u in range(p.n)]
        r = min(range(p.n), key=lambda u: size[u])
        if p.labels.count(p.labels[r]) == 1 and all(2 * size[r] <= size[u] for u in range(p.n) if u != r):
            out[i] = r
    return out


def _star_centres(g: PropertyGraph, stars: dict[int, Pattern], keys: dict[int, int]) -> DataFrame:
    """``pid, v, most``: the centres of stars whose centre has a label of its own, and the most neighbours of the centre's label
    that a possible leaf of it has. Where that is 1, its sets meet no others, and no embedding is built to know it."""
    need, arcs = [], set()
    for i, p in stars.items():
        count: dict = {}
        for w in p.neighbours[keys[i]]:
            count[p.labels[w]] = count.get(p.labels[w], 0) + 1
            arcs.add((p.labels[keys[i]], p.labels[w]))
        need += [(i, p.labels[keys[i]], near, c, len(count)) for near, c in count.items()]
    spark = g.edges.sparkSession
    pairs = F.broadcast(spark.createDataFrame(sorted(arcs), "src_label string, dst_label string"))
    asked = F.broadcast(spark.createDataFrame(need, "pid int, label string, near string, least int, needs int"))
    back = g.label_profile().select(F.col("v").alias("dst"), F.col("near").alias("src_label"), F.col("cnt").alias("back"))
    ends = g.adj.join(pairs, ["src_label", "dst_label"], "left_semi").join(back, ["dst", "src_label"])
    near = ends.groupBy(F.col("src").alias("v"), F.col("src_label").alias("label"), F.col("dst_label").alias("near")).agg(F.count("*").alias("cnt"), F.max("back").alias("most"))
    whole = near.join(asked, ["label", "near"]).filter("cnt >= least").groupBy("pid", "v").agg(F.count("*").alias("n"), F.max("needs").alias("needs"), F.max("most").alias("most"))
    return cut(whole.filter("n = needs").select("pid", "v", "most"), "centres")


#: Sets of one pattern that a task may scan one after the other.
SCAN = 500_000


@passing()
def greedy_disjoint_many(g: PropertyGraph, patterns: list[Pattern], seed: int = 0, scan: int = SCAN) -> list[int]:
    """Size of a maximal family of disjoint embeddings of each pattern, in order of (conflict degree, seeded hash). Equal to the
    sequential scan of that order.

    Sets that all hold one vertex and meet no other sets give one, whichever is first: they are counted by that vertex, stars
    without building them. Of the rest, patterns with at most ``scan`` sets are scanned, a pattern a task; larger ones are thinned
    in parallel rounds for all patterns at once, where a set goes in when it is the first at all of its vertices and what touches
    it goes out. A set stays one row: what its vertices say is joined place by place.
    """
    total = [0] * len(patterns)
    if not patterns:
        return total

    def add(rows: DataFrame) -> None:
        for r in rows.collect():  # a row per pattern
            total[r.pid] += r.n

    number = F.count("*").alias("n")
    keys = _key_roles(g, patterns)
    stars = {i: patterns[i] for i, r in keys.items() if len(patterns[i].neighbours[r]) == patterns[i].n - 1}
    plain, found = [i for i in range(len(patterns)) if i not in stars], []
    if stars:
        centres = _star_centres(g, stars, keys)
        add(centres.filter("most = 1").groupBy("pid").agg(number))
        met = centres.filter("most > 1").select("pid", "v")
        if left := sorted(r.pid for r in met.select("pid").distinct().collect()):
            found.append((left, met))
    found += [(plain, None)] if plain else []
    sets = None
    for places, only in found:
        number_of = F.array(*(F.lit(i) for i in places))
        if only is not None:
            only = only.join(F.broadcast(g.edges.sparkSession.createDataFrame(list(enumerate(places)), "place int, pid int")), "pid").select(F.col("place").alias("pid"), "v")
        rows = embedding_items(g, [patterns[i] for i in places], keys={j: keys[i] for j, i in enumerate(places) if i in keys}, only=only).withColumn("pid", number_of[F.col("pid")])
        sets = rows if sets is None else sets.unionByName(rows)
    if sets is None:
        return total
    sets = cut(sets.select("pid", "key", F.xxhash64("items").alias("id"), F.transform("items", lambda x: x.cast("long")).alias("items")), "sets")
    here = sets.select("pid", "key", F.explode("items").alias("v")).groupBy("pid", "v").agg(F.count("*").alias("here"), F.min("key").alias("lo"), F.max("key").alias("hi"))
    here = cut(here.select("pid", "v", "here", F.coalesce(F.col("lo") == F.col("hi"), F.lit(False)).alias("one")), "degrees")
    mixed = {r.pid for r in here.filter("NOT one").select("pid").distinct().collect()}
    if apart := [i for i in keys if i not in mixed]:
        add(sets.filter(F.col("pid").isin(apart)).groupBy("pid").agg(F.count_distinct("key").alias("n")))
    if not mixed:
        return total
    left = sets.filter(F.col("pid").isin(sorted(mixed))).withColumn("c", F.lit(0).cast("long")).withColumn("apart", F.lit(True))
    places = range(max(patterns[i].n for i in mixed))
    for i in places:
        at = here.select("pid", F.col("v").alias("at"), "here", "one")
        left = left.withColumn("at", F.get("items", F.lit(i))).join(at, ["pid", "at"], "left").withColumn("c", F.col("c") + F.coalesce("here", F.lit(0))).withColumn("apart", F.col("apart") & F.coalesce("one", F.lit(True))).drop("at", "here", "one")
    prio = F.struct(F.col("c"), F.xxhash64(F.lit(seed), F.col("id")).alias("h"), F.col("id"), F.size("items").alias("size")).alias("p")
    left = cut(left.select("pid", "key", "items", prio, "apart"), "disjoint")
    if mixed & set(keys):
        alone = cut(left.filter("key IS NOT NULL").groupBy("pid", "key").agg(F.bool_and("apart").alias("apart")).filter("apart"), "alone")
        add(alone.groupBy("pid").agg(number))
        left = left.join(alone.select("pid", "key"), ["pid", "key"], "left_anti")
    left = left.select("pid", "items", "p")
    small = None
    while True:
        size = {r.pid: r.n for r in left.groupBy("pid").agg(number).collect()}  # a row per pattern
        few, large = ([i for i, n in size.items() if (n <= scan) == side] for side in (True, False))
        if few:
            part = left.filter(F.col("pid").isin(few))
            small = part if small is None else small.unionByName(part)
        if not large:
            break
        left = left.filter(F.col("pid").isin(large))
        best = cut(left.select("pid", "p", F.explode("items").alias("v")).groupBy("pid", "v").agg(F.min("p").alias("p")), "best")
        chosen = cut(best.groupBy("pid", "p").agg(number).filter("n = p.size").select("pid", "p"), "chosen")
        add(chosen.groupBy("pid").agg(number))
        # A chosen set is the best at each of its vertices.
        taken = cut(best.join(chosen, ["pid", "p"], "left_semi").select("pid", F.col("v").alias("at")), "taken")
        for i in places:
            left = left.withColumn("at", F.get("items", F.lit(i))).join(taken, ["pid", "at"], "left_anti").drop("at")
        left = cut(left.select("pid", "items", "p"), "disjoint")
    if small is not None:
        vertices = [f"i{i}" for i in places]

        def scanned(df):
            used: set = set()
            n = 0
            for row in df.sort_values(["c", "h", "id"])[vertices].to_numpy().tolist():
                if used.isdisjoint(row):
                    used.update(row)
                    n += 1
            return df.head(1)[["pid"]].assign(n=n)

        # A place that a smaller pattern has not repeats its first vertex.
        flat = small.select("pid", "p.c", "p.h", "p.id", *(F.coalesce(F.get("items", F.lit(i)), F.get("items", F.lit(0))).alias(v) for i, v in enumerate(vertices)))
        add(flat.groupBy("pid").applyInPandas(scanned, "pid int, n long"))
    return total


def greedy_disjoint(g: PropertyGraph, p: Pattern, seed: int = 0) -> int:
    return greedy_disjoint_many(g, [p], seed)[0]


@passing()
def mis_exact_many(g: PropertyGraph, patterns: list[Pattern], max_embeddings: int = 20_000, conflict: str = "vertex") -> list[int | None]:
    """The most mutually compatible embeddings of each pattern: embeddings that share items, however far round, are one
    component, solved by branch and bound on the executors, and components are summed. None only where a single component has
    more than ``max_embeddings``, the most that a task meets. ``conflict``: shared vertex, shared 'edge', or 'harmful' overlap
    (some role's two images both lie in the common part)."""
    out: list[int | None] = [0] * len(patterns)
    if not patterns:
        return out
    items = cut(embedding_items(g, patterns, conflict).withColumn("id", F.xxhash64("pid", "items")), "embeddings")
    at = items.select("pid", "id", F.explode("items").alias("v"))
    hubs = at.groupBy("pid", "v").agg(F.min("id").alias("a"))
    stars = at.join(hubs, ["pid", "v"]).select("a", F.col("id").alias("b")).distinct()
    parted = cut(items.join(components(stars), F.col("id") == F.col("node")).select("pid", "component", "items"), "parted")
    large = parted.groupBy("pid", "component").agg(F.count("*").alias("n")).filter(F.col("n") > max_embeddings).select("pid").distinct()
    over = [r.pid for r in large.collect()]  # at most a row per pattern

    def solve(df):
        rows = [tuple(x) for x in df["items"]]
        best = most_independent(harmful_clashes(rows)) if conflict == "harmful" else disjoint_most([frozenset(x) for x in rows])
        return df.head(1)[["pid"]].assign(best=best)

    solved = parted.filter(~F.col("pid").isin(over)).groupBy("pid", "component").applyInPandas(solve, "pid int, best long")
    for r in solved.groupBy("pid").agg(F.sum("best").alias("best")).collect():  # a row per pattern
        out[r.pid] = r.best
    for i in over:
        out[i] = None
    return out


def mis_exact(g: PropertyGraph, p: Pattern, max_embeddings: int = 20_000, conflict: str = "vertex") -> int | None:
    return mis_exact_many(g, [p], max_embeddings, conflict)[0]


def _meeting(sets: list) -> list[set]:
    """Per set the others that share an element with it."""
    at: dict = {}
    for i, s in enumerate(sets):
        for v in s:
            at.setdefault(v, []).append(i)
    clash = [set() for _ in sets]
    for ids in at.values():
        for i in ids:
            clash[i].update(ids)
    for i, c in enumerate(clash):
        c.discard(i)
    return clash


def harmful_clashes(maps: list[tuple]) -> list[set]:
    """Pairs of embeddings with a role whose images under both lie in their common part."""
    sets = [frozenset(m) for m in maps]
    return [{j for j in near if any(a in sets[j] and b in sets[i] for a, b in zip(maps[i], maps[j]))} for i, near in enumerate(_meeting(sets))]


def disjoint_most(sets: list[frozenset]) -> int:
    """Exact largest disjoint subfamily."""
    return most_independent(_meeting(sets))


def most_independent(clash: list[set]) -> int:
    """Exact largest independent set of a conflict graph."""

    def best(live: frozenset) -> int:
        if not live:
            return 0
        low = min(live, key=lambda i: (len(clash[i] & live), i))
        near = clash[low] & live
        if len(near) <= 1:
            return 1 + best(live - near - {low})
        seen, todo = {low}, [low]
        while todo:
            for j in clash[todo.pop()] & live:
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        if len(seen) < len(live):
            return best(frozenset(seen)) + best(live - seen)
        if all(len(clash[i] & live) == len(live) - 1 for i in live):
            return 1
        top = max(live, key=lambda i: (len(clash[i] & live), -i))
        return max(1 + best(live - clash[top] - {top}), best(live - {top}))

    import sys

    sys.setrecursionlimit(max(sys.getrecursionlimit(), 4 * len(clash) + 1000))
    return best(frozenset(range(len(clash))))


def images_of(g: PropertyGraph, patterns: list[Pattern]) -> DataFrame:
    """``pattern_id, u, v``: the images of many patterns. Where swept domains are the images no embedding is built; for the others
    there is one chain of joins for each unlabelled edge list."""
    simple = {i: p for i, p in enumerate(patterns) if exact_domains(p)}
    out = None
    if simple:
        out = candidate_domains(g, simple, max(map(reach_of, simple.values()))).select(F.col("pid").alias("pattern_id"), "u", "v")
    for places in _by_shape(patterns):
        places = [i for i in places if i not in simple]
        if places:
            img = image_table(pattern_embeddings(g, [patterns[i] for i in places]), "pattern_id", patterns[places[0]].n)
            img = img.select(F.array(*(F.lit(i) for i in places))[F.col("pattern_id")].alias("pattern_id"), "u", "v")
            out = img if out is None else out.unionByName(img)
    return cut(out, "images")


def exact_fractional(g: PropertyGraph, patterns: dict[int, Pattern], rows: int = 8192) -> DataFrame:
    """``pattern_id, fractional`` of patterns whose domains are exact, by label weights. A vertex's share of a neighbouring domain
    does not ask which pattern the domain belongs to: each edge is met once, with the bit set of domains at its end, and a vertex
    is scored for all patterns from the sums by bit set. ``rows``: neighbour rows that a task holds against the domains."""
    own, state, passes = swept_bits(g, patterns)
    keys: dict = {}
    for bits in passes.values():
        keys.setdefault(bits, len(keys))
    names = [f"d{c}" for c in range(len(keys) // BITS + 1)]
    inside = cut(own.join(domains_of(g, own, state, keys, names), state).select("v", *names), "inside")
    roles: dict = {}
    places = [(i, u, roles.setdefault((keys[passes[i, u]], tuple(sorted({keys[passes[i, w]] for w in p.neighbours[u]}))), len(roles))) for i, p in patterns.items() for u in range(p.n)]
    spark = g.edges.sparkSession
    pairs = F.broadcast(spark.createDataFrame(sorted({(p.labels[u], p.labels[w]) for p in patterns.values() for u in range(p.n) for w in p.neighbours[u]}), "src_label string, dst_label string"))
    share = g.label_profile().join(inside, "v").select(F.col("v").alias("dst"), F.col("near").alias("src_label"), (1 / F.col("cnt")).alias("s"), *names)
    near = g.adj.join(pairs, ["src_label", "dst_label"], "left_semi").join(share, ["dst", "src_label"]).select(F.col("src").alias("v"), "s", *names)
    near = near.repartition("v").groupBy("v", *names).agg(F.sum("s").alias("s")).groupBy("v").agg(F.collect_list(F.struct("s", *names)).alias("near"))

    def members(columns):
        """Bits of columns as a table of booleans, a row per entry."""
        return np.concatenate([(c[:, None] >> np.arange(BITS)) & 1 for c in columns], axis=1)[:, : len(keys)].astype(bool)

    def score(batches):
        sums = np.zeros(len(roles))
        for batch in batches:
            ends = np.cumsum(np.asarray(batch.column("near").value_lengths()))
            at = 0
            while at < batch.num_rows:
                before = ends[at - 1] if at else 0
                to = max(at + 1, int(np.searchsorted(ends, before + rows, "right")))
                part = batch.slice(at, to - at)
                starts = np.concatenate([[0], ends[at : to - 1] - before]).astype(np.int64)
                s, *bits = (x.to_numpy(zero_copy_only=False) for x in part.column("near").flatten().flatten())
                shares = np.minimum(1.0, np.add.reduceat(members(bits) * s[:, None], starts))
                member = members([part.column(c).to_numpy(zero_copy_only=False) for c in names])
                for (u, xs), place in roles.items():
                    mine = member[:, u]
                    if mine.any():
                        sums[place] += shares[np.ix_(mine, xs)].min(axis=1).sum()
                at = to
        yield pa.RecordBatch.from_pydict({"place": pa.array(range(len(roles)), pa.int32()), "s": pa.array(sums, pa.float64())})

    scored = near.join(inside, "v").select("near", *names).mapInArrow(score, "place int, s double").groupBy("place").agg(F.sum("s").alias("s"))
    found = scored.join(F.broadcast(spark.createDataFrame(places, "pattern_id int, u int, place int")), "place")
    return found.groupBy("pattern_id").agg(F.round(F.min("s"), 6).alias("fractional"))


@passing()
def fractional_of(g: PropertyGraph, patterns: list[Pattern], weights: str = "label") -> list[float]:
    """Fractional support of each pattern: one job for those whose domains are exact, one over their images for the others."""
    out = [0.0] * len(patterns)
    exact = {i: p for i, p in enumerate(patterns) if weights == "label" and exact_domains(p)}
    if exact:
        for r in exact_fractional(g, exact).collect():
            out[r.pattern_id] = r.fractional
    if rest := [i for i in range(len(patterns)) if i not in exact]:
        arcs = g.edges.sparkSession.createDataFrame([(j, a, b) for j, i in enumerate(rest) for a in range(patterns[i].n) for b in patterns[i].neighbours[a]], "pattern_id int, u int, x int")
        for r in fractional_table(g, images_of(g, [patterns[i] for i in rest]), "pattern_id", arcs, weights).collect():
            out[rest[r.pattern_id]] = r.fractional
    return out
