"""Progressive evaluation of many patterns at once: bounds over confirmed and undecided candidates, refined by batches of
anchored verifications. Patterns are numbered; every table carries the number, so a round costs one chain of joins for each
unlabelled shape, however many patterns are open."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import density as D
from ..graph import PropertyGraph
from ..pattern import Pattern
from ..plans.match import order_vertices
from ..plans.scratch import cut

#: A capped search that lost rows is tried again with eight times the cap; beyond this many times without one.
WIDER, WIDEST = 8, 512


@dataclass
class Evaluation:
    value: int
    pruned: bool
    lb: int
    ub: int
    trace: list = field(default_factory=list)
    stats: dict = field(default_factory=dict)


def _small(g: PropertyGraph, rows: list[tuple], schema: str) -> DataFrame:
    """A broadcast table of a few rows a pattern."""
    return F.broadcast(g.edges.sparkSession.createDataFrame(rows, schema))


def reach_of(p: Pattern) -> int:
    """Sweeps after which a vertex's domain has heard from every pattern vertex; the neighbour-label counts are the first step."""
    far = 0
    for u in range(p.n):
        seen, edge, depth = {u}, {u}, 0
        while edge := {w for v in edge for w in p.neighbours[v]} - seen:
            seen |= edge
            depth += 1
        far = max(far, depth)
    return max(far - 1, 0)


def exact_domains(p: Pattern) -> bool:
    """Whether swept domains are the images: in trees without a repeated label no two vertices can meet in one data vertex, and
    in stars the neighbour-label counts keep the leaves apart."""
    if len(p.edges) != p.n - 1:
        return False
    return len(set(p.labels)) == p.n or max(len(x) for x in p.neighbours) == p.n - 1


def candidate_domains(g: PropertyGraph, patterns: dict[int, Pattern], sweeps: int | None = 1) -> DataFrame:
    """``pid, u, v``: per pattern vertex the data vertices that pass its label and neighbour-label counts, then semi-join sweeps
    along the pattern's edges (``None``: until no domain shrinks)."""
    need, arcs = [], []
    for i, p in patterns.items():
        for u in range(p.n):
            count: dict = {}
            for w in p.neighbours[u]:
                count[p.labels[w]] = count.get(p.labels[w], 0) + 1
                arcs.append((i, u, w, p.labels[w], len(p.neighbours[u])))
            need += [(i, u, p.labels[u], lab, c, len(count)) for lab, c in count.items()]
    asked = _small(g, need, "pid int, u int, label string, near string, least int, needs int")
    dom = g.label_profile().join(asked, ["label", "near"]).filter("cnt >= least").groupBy("pid", "u", "v").agg(F.count("*").alias("n"), F.max("needs").alias("needs")).filter("n = needs").select("pid", "u", "v")
    if all(len(p.edges) == 1 for p in patterns.values()) or sweeps == 0:
        return dom
    ways = _small(g, arcs, "pid int, u int, w int, dst_label string, degree int")
    adj, turn, last = g.adj.select(F.col("src").alias("v"), F.col("dst").alias("y"), "dst_label"), 0, None
    while sweeps is None or turn < sweeps:
        dom = cut(dom, "domains")
        if sweeps is None:
            size = dom.count()
            if size == last:
                break
            last = size
        reach = dom.join(ways, ["pid", "u"]).join(adj, ["v", "dst_label"]).join(dom.select("pid", F.col("u").alias("w"), F.col("v").alias("y")), ["pid", "w", "y"], "left_semi")
        dom = reach.groupBy("pid", "u", "v").agg(F.count_distinct("w").alias("n"), F.max("degree").alias("degree")).filter("n = degree").select("pid", "u", "v")
        turn += 1
    return dom


def orbit_candidates(g: PropertyGraph, patterns: dict[int, Pattern], sweeps: int | None = None) -> DataFrame:
    """``pid, orbit, v, state``: candidates that pass for every member of the orbit; 1 is confirmed, 0 open. ``sweeps`` defaults
    to as many as the patterns are wide; then patterns whose domains are exact need no verification."""
    wide = max(map(reach_of, patterns.values()))
    sweeps = wide if sweeps is None else sweeps
    parts = _small(g, [(i, u, k, len(part)) for i, p in patterns.items() for k, part in enumerate(p.orbits) for u in part], "pid int, u int, orbit int, size int")
    whole = candidate_domains(g, patterns, sweeps).join(parts, ["pid", "u"]).groupBy("pid", "orbit", "v").agg(F.count("*").alias("n"), F.max("size").alias("size")).filter("n = size")
    known = [i for i, p in patterns.items() if reach_of(p) <= sweeps and exact_domains(p)]
    return cut(whole.select("pid", "orbit", "v", F.col("pid").isin(known).cast("int").alias("state")), "candidates")


#: Bits in a column of a bit set, without the sign.
BITS = 63


def _bit_rows(rows: list[tuple[tuple, set]], width: int) -> list[tuple]:
    """Each key with its set of bits as columns."""
    return [(*key, *(sum(1 << (b % BITS) for b in bits if b // BITS == c) for c in range(width))) for key, bits in rows]


def _columns(prefix: str, width: int) -> list[str]:
    return [f"{prefix}{c}" for c in range(width)]


def domains_of(g: PropertyGraph, own: DataFrame, state: list[str], keys: dict, names: list[str]) -> DataFrame:
    """The distinct bit sets, each with the domains that it lies in as bits of the columns ``names``. ``keys``: what a domain asks
    for, and its place."""
    need = _columns("n", len(state))
    rules = [(*n, *k) for n, k in zip(_bit_rows([((), bits) for bits in keys], len(state)), _bit_rows([((), {b}) for b in keys.values()], len(names)))]
    rules = _small(g, rules, ", ".join(f"{c} long" for c in (*need, *names)))
    holds = " AND ".join(f"{c} & {n} = {n}" for c, n in zip(state, need))
    return cut(own.select(*state).distinct().join(rules, F.expr(holds)).groupBy(*state).agg(*(F.bit_or(c).alias(c) for c in names)), "domains")


def swept_bits(g: PropertyGraph, patterns: dict[int, Pattern]) -> tuple[DataFrame, list[str], dict[tuple[int, int], frozenset]]:
    """A row per vertex with the tests that it passes as columns of bits, the names of the columns, and the bits that a vertex in the
    domain of ``(pattern, u)`` has. For patterns whose domains are exact (see :func:`exact_domains`).

    A vertex carries one bit set, whatever the number of patterns: first counts of neighbours by label, then, by sweep, which
    domains lie next to it. Patterns share tests that are the same. Neighbours at a pattern's leaf are in its domain whenever the
    counts hold, so those arcs need no sweep.
    """
    tests: dict = {}
    passes: dict[tuple[int, int], frozenset] = {}
    for i, p in patterns.items():
        for u in range(p.n):
            count: dict = {}
            for w in p.neighbours[u]:
                count[p.labels[w]] = count.get(p.labels[w], 0) + 1
            passes[i, u] = frozenset(tests.setdefault((p.labels[u], near, c), len(tests)) for near, c in count.items())
    width = len(tests) // BITS + 1
    state = _columns("s", width)
    asked = _small(g, _bit_rows([(t, {b}) for t, b in tests.items()], width), "label string, near string, least int, " + ", ".join(f"{c} long" for c in state))
    own = g.label_profile().join(asked, ["label", "near"]).filter("cnt >= least").groupBy("v").agg(*(F.bit_or(c).alias(c) for c in state))
    own = cut(own, "tests")
    for _ in range(max(map(reach_of, patterns.values()))):
        arcs = [(i, u, w) for i, p in patterns.items() for u in range(p.n) for w in p.neighbours[u] if len(p.neighbours[w]) > 1]
        keys: dict = {}
        for i, _, w in arcs:
            keys.setdefault(passes[i, w], len(keys))
        near = _columns(f"s{len(state)}_", len(keys) // BITS + 1)
        domains = domains_of(g, own, state, keys, near)
        pairs = _small(g, sorted({(patterns[i].labels[u], patterns[i].labels[w]) for i, u, w in arcs}), "src_label string, dst_label string")
        ends = g.adj.join(pairs, ["src_label", "dst_label"], "left_semi").select(F.col("src").alias("v"), F.col("dst").alias("y"))
        reached = ends.join(own.join(domains, state).select(F.col("v").alias("y"), *near), "y").groupBy("v").agg(*(F.bit_or(c).alias(c) for c in near))
        own = cut(own.join(reached, "v", "left").select("v", *state, *(F.coalesce(c, F.lit(0)).alias(c) for c in near)), "tests")
        # A column's bits begin at its place, so a new sweep begins at a new column.
        first = len(state) * BITS
        passes = {(i, u): passes[i, u] | {first + keys[passes[i, w]] for w in patterns[i].neighbours[u] if len(patterns[i].neighbours[w]) > 1} for i, u in passes}
        state += near
    return own, state, passes


def exact_histograms(g: PropertyGraph, patterns: dict[int, Pattern]) -> dict[int, dict[int, int]]:
    """By pattern whose domains are exact: masks of orbits with the number of vertices in them, read off the distinct bit sets."""
    out: dict[int, dict[int, int]] = {i: {} for i in patterns}
    if not patterns:
        return out
    own, state, passes = swept_bits(g, patterns)
    need = _columns("n", len(state))
    roles = _bit_rows([((i, k), passes[i, part[0]]) for i, p in patterns.items() for k, part in enumerate(p.orbits)], len(state))
    roles = _small(g, roles, "pid int, orbit int, " + ", ".join(f"{c} long" for c in need))
    sets = cut(own.groupBy(*state).agg(F.count("*").alias("n")), "sets")
    holds = " AND ".join(f"{c} & {n} = {n}" for c, n in zip(state, need))
    masks = sets.join(roles, F.expr(holds)).groupBy(*state, "pid").agg(F.bit_or(F.expr("shiftleft(1, orbit)")).alias("mask"), F.max("n").alias("n"))
    for r in masks.groupBy("pid", "mask").agg(F.sum("n").alias("n")).collect():  # at most 2^orbits rows of a pattern
        out[r.pid][r.mask] = r.n
    return out


def histograms(cand: DataFrame, pids) -> dict[int, tuple[dict, dict, int, int]]:
    """By pattern: masks of confirmed, and of confirmed or open vertices, the mask of orbits with an open one, how many are open.
    One job; at most 4^orbits rows of a pattern reach the driver."""
    bit = F.expr("shiftleft(1, orbit)")
    rows = cand.filter(F.col("pid").isin(list(pids))).groupBy("pid", "v").agg(F.bit_or(F.when(F.col("state") == 1, bit).otherwise(0)).alias("c"), F.bit_or(bit).alias("d")).groupBy("pid", "c", "d").agg(F.count("*").alias("n")).collect()
    out: dict = {i: ({}, {}, 0, 0) for i in pids}
    for r in rows:
        con, pos, orbits, many = out[r.pid]
        if r.c:
            con[r.c] = con.get(r.c, 0) + r.n
        pos[r.d] = pos.get(r.d, 0) + r.n
        out[r.pid] = (con, pos, orbits | (r.d & ~r.c), many + r.n * (r.d & ~r.c).bit_count())
    return out


def bounds(con: dict, pos: dict, sizes: list[int], measure: str = "density", tau: int | None = None) -> tuple[int, int]:
    """Floored bounds of the density support, or of the least image."""
    if measure == "density":
        return D.density_bounds(con, pos, sizes, tau)
    return tuple(min(D.coverage(h, 1 << i) for i in range(len(sizes))) for h in (con, pos))


def pick_target(con: dict, pos: dict, sizes: list[int], rate: float, select: str = "adaptive", switch: float = 0.5) -> list[int]:
    """Orbits by preference: in the group and orbit of least upper bound while verifications mostly fail, else of least lower."""
    use_ub = select == "lower_ub" or select == "adaptive" and rate < switch
    hist = pos if use_ub else con
    of = lambda i: D.coverage(hist, 1 << i) / sizes[i]
    groups = D.overlap_components(pos, len(sizes))
    worst = lambda part: min(D.coverage(hist, s) / D.weight_of(s, sizes) for s in D._subsets(part))
    out: list[int] = []
    for part in sorted(groups, key=worst):
        out += sorted((i for i in range(len(sizes)) if part >> i & 1), key=of)
    return out


def _probe(g: PropertyGraph, patterns: dict[int, Pattern], cand: DataFrame, todo: DataFrame, targets: dict[int, int], cap: int | None) -> tuple[DataFrame, DataFrame | None]:
    """One embedding through each anchor of ``todo(pid, v)``, at vertex ``targets[pid]``, as ``pid, anchor, img``; and the anchors
    whose search was cut short (None without a cap). Partial embeddings through many open vertices are kept first."""
    shapes: dict = {}
    for i, u in targets.items():
        shapes.setdefault((patterns[i].n, patterns[i].edges, u), []).append(i)
    hits = lost = None
    for (n, edges, u), pids in shapes.items():
        bare = Pattern(("*",) * n, edges)
        order = order_vertices(bare, start=u)
        rows = todo.filter(F.col("pid").isin(pids)).select("pid", F.col("v").alias("anchor"), F.col("v").alias(f"u{u}"), F.lit(0).alias("open"))
        for k in range(1, n):
            w, placed = order[k], order[:k]
            near = sorted(bare.neighbours[w] & set(placed), key=placed.index)
            orbit_of = _small(g, [(i, next(o for o, part in enumerate(patterns[i].orbits) if w in part)) for i in pids], "pid int, orbit int")
            mine = cand.join(orbit_of, ["pid", "orbit"]).select("pid", F.col("v").alias(f"u{w}"), "state")
            rows = rows.join(g.adj.select(F.col("src").alias(f"u{near[0]}"), F.col("dst").alias(f"u{w}")), f"u{near[0]}").join(mine, ["pid", f"u{w}"])
            for x in placed:
                if x != near[0]:
                    rows = rows.filter(F.col(f"u{x}") != F.col(f"u{w}"))
            for x in near[1:]:
                rows = rows.join(g.adj.select(F.col("src").alias(f"u{x}"), F.col("dst").alias(f"u{w}")), [f"u{x}", f"u{w}"], "left_semi")
            rows = rows.withColumn("open", F.col("open") + 1 - F.col("state")).drop("state")
            if cap is not None and k + 1 < n:
                turn = F.row_number().over(Window.partitionBy("pid", "anchor").orderBy(F.desc("open"), F.xxhash64(*(f"u{x}" for x in order[: k + 1]))))
                rows = cut(rows.withColumn("turn", turn).filter(F.col("turn") <= cap + 1), "partial")
                over = rows.filter(F.col("turn") > cap).select("pid", "anchor")
                lost = over if lost is None else lost.unionByName(over)
                rows = rows.filter(F.col("turn") <= cap).drop("turn")
        best = rows.groupBy("pid", "anchor").agg(F.min_by(F.array(*(f"u{x}" for x in range(n))), F.struct(-F.col("open"), F.xxhash64(*(f"u{x}" for x in range(n))))).alias("img"))
        hits = best if hits is None else hits.unionByName(best)
    return cut(hits, "hits"), lost


def evaluate_many(g: PropertyGraph, patterns: dict[int, Pattern], tau: int = 0, *, cand: DataFrame | None = None, measure: str = "density", enough: int | None = None, select: str = "adaptive", use_lb: bool = True, batch: int = 4096, cap: int | None = 64, sweeps: int | None = None, observe=None) -> dict[int, Evaluation]:
    """The support of each numbered pattern, or a proof that it is at most ``tau`` (value -1).

    Each round takes a batch of open candidates of one orbit of each pattern, those in several orbits first, and looks for an
    embedding through each; an embedding confirms all its vertices for their orbits, a complete search without one refutes its
    candidate, one that the cap cut short is tried again with a wider cap. Batches double. Without ``use_lb`` only the upper
    bound can end early; with ``enough`` a lower bound that reaches it ends too (the value is then that bound). ``cand``: the
    table of :func:`orbit_candidates`. ``observe(cand)`` sees every round's table.
    """
    sizes = {i: [len(o) for o in p.orbits] for i, p in patterns.items()}
    out: dict[int, Evaluation] = {}
    live = set(patterns)
    if not live:
        return out
    cand = (orbit_candidates(g, patterns, sweeps) if cand is None else cand.filter(F.col("pid").isin(list(live)))).select("pid", "orbit", "v", "state")
    tried, hit, trace, rounds = dict.fromkeys(live, 0), dict.fromkeys(live, 0), {i: [] for i in live}, 0
    places = _small(g, [(i, u, k) for i, p in patterns.items() for k, part in enumerate(p.orbits) for u in part], "pid int, u int, orbit int")
    while True:
        if observe:
            observe(cand)
        targets: dict[int, int] = {}
        for i, (con, pos, open_orbits, many) in histograms(cand, live).items():
            lb, ub = bounds(con, pos, sizes[i], measure)
            trace[i].append((rounds, lb, ub, sum(con.values()), many))
            if ub <= tau or (lb == ub and use_lb) or not open_orbits or (enough is not None and lb >= enough):
                value = -1 if ub <= tau else lb if use_lb else ub
                out[i] = Evaluation(value, ub <= tau, lb, ub, trace[i], {"verifications": tried[i], "success": hit[i], "rounds": rounds})
                live.discard(i)
            else:
                order = pick_target(con, pos, sizes[i], hit[i] / tried[i] if tried[i] else 0.0, select)
                targets[i] = next(k for k in order if open_orbits >> k & 1)
        if not live:
            return out
        asked = _small(g, list(targets.items()), "pid int, orbit int")
        roles = cand.filter(F.col("pid").isin(list(live))).withColumn("roles", F.count("*").over(Window.partitionBy("pid", "v")))
        turn = F.row_number().over(Window.partitionBy("pid").orderBy(F.desc("roles"), F.xxhash64("v")))
        todo = cut(roles.filter("state = 0").join(asked, ["pid", "orbit"]).withColumn("turn", turn).filter(F.col("turn") <= batch).select("pid", "orbit", "v"), "batch")
        anchors = {i: patterns[i].orbits[k][0] for i, k in targets.items()}
        hits, lost = _probe(g, patterns, cand, todo, anchors, cap)
        found, width = hits, cap
        while lost is not None:
            names = hits.select("pid", F.col("anchor").alias("v"))
            again = cut(todo.join(names, ["pid", "v"], "left_anti").join(lost.select("pid", F.col("anchor").alias("v")), ["pid", "v"], "left_semi"), "again")
            if again.isEmpty():
                break
            width = width * WIDER if width < cap * WIDEST else None
            todo_left = again.select("pid", "orbit", "v")
            more, lost = _probe(g, patterns, cand, todo_left, anchors, width)
            found = found.unionByName(more)
            hits = found
        named = found.select("pid", F.col("anchor").alias("v")).distinct()
        failed = todo.join(named, ["pid", "v"], "left_anti")
        seen = found.select("pid", F.posexplode("img").alias("u", "v")).join(places, ["pid", "u"]).select("pid", "orbit", "v", F.lit(1).alias("hit")).distinct()
        counts = todo.groupBy("pid").count().collect(), named.groupBy("pid").count().collect()  # a row per pattern
        for into, got in zip((tried, hit), counts):
            for r in got:
                into[r.pid] += r["count"]
        marked = cand.filter(F.col("pid").isin(list(live))).join(seen, ["pid", "orbit", "v"], "left").select("pid", "orbit", "v", F.greatest("state", F.coalesce("hit", F.lit(0))).alias("state"))
        cand = cut(marked.join(failed, ["pid", "orbit", "v"], "left_anti"), "candidates")
        rounds, batch = rounds + 1, batch * 2


def evaluate(g: PropertyGraph, p: Pattern, tau: int = 0, **options) -> Evaluation:
    """:func:`evaluate_many` of one pattern."""
    return evaluate_many(g, {0: p}, tau, **options)[0]


def supports_at_least(g: PropertyGraph, p: Pattern, theta: int, measure: str = "min_image", **options) -> bool:
    """Whether the support reaches ``theta``; the search ends as soon as either bound decides."""
    return theta <= 0 or evaluate(g, p, theta - 1, measure=measure, enough=theta, **options).value >= theta


def invariant_holds(cand: DataFrame, img: DataFrame, p: Pattern, pid: int = 0) -> bool:
    """Confirmed vertices are images, and images are confirmed or open: ``img(u, v)`` of one pattern against its candidates."""
    of = F.element_at(F.create_map(*(F.lit(x) for k, part in enumerate(p.orbits) for u in part for x in (u, k))), F.col("u")).alias("orbit")
    images, mine = img.select(of, "v").distinct(), cand.filter(F.col("pid") == pid)
    confirmed = mine.filter("state = 1").select("orbit", "v")
    return confirmed.exceptAll(images).isEmpty() and images.exceptAll(mine.select("orbit", "v")).isEmpty()
