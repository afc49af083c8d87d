"""Miners: best-first top-k, threshold-based engines with calibration, the greedy engine, brute force."""

from __future__ import annotations

import heapq
import threading
import time
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import PropertyGraph
from ..pattern import Pattern, all_extensions, canonical_extensions, from_code, topology
from ..plans.scratch import passing
from . import supports as S
from .evaluate import bounds, evaluate_many, exact_domains, exact_histograms, histograms, orbit_candidates

#: Patterns with exact domains that one job scores by the fractional measure.
MANY = 256

ANSWERS = "rank int, code string, n_edges int, support double, family string"


def edge_patterns(g: PropertyGraph) -> DataFrame:
    """``la, lb, img_a, img_b, min_image, density`` of every label pair (la <= lb), from the profile's one row per vertex and label."""
    sides = g.label_profile().groupBy(F.col("label").alias("src_label"), F.col("near").alias("dst_label")).agg(F.count("*").alias("n"))
    back = sides.select(F.col("src_label").alias("dst_label"), F.col("dst_label").alias("src_label"), F.col("n").alias("m"))
    out = sides.filter("src_label <= dst_label").join(back, ["src_label", "dst_label"])
    small = F.least("n", "m")
    return out.select(F.col("src_label").alias("la"), F.col("dst_label").alias("lb"), F.col("n").alias("img_a"), F.col("m").alias("img_b"), small.alias("min_image"), F.when(F.col("src_label") == F.col("dst_label"), F.floor(F.col("n") / 2)).otherwise(small).cast("long").alias("density"))


@dataclass
class Run:
    """Answers in order, and counters of the search."""

    answers: list = field(default_factory=list)
    stats: dict = field(default_factory=lambda: {"evaluated": 0, "pruned": 0, "jobs": 0, "generated": 0})

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame([(i + 1, str(p), len(p.edges), float(s), topology(p)) for i, (s, p) in enumerate(self.answers)], ANSWERS)


class Deadline:
    """Cancels the jobs of its block after ``seconds`` and swallows what that raises; ``over`` says so."""

    def __init__(self, spark: SparkSession, seconds: float | None):
        self.context, self.tag, self.over = spark.sparkContext, f"mine-{uuid.uuid4().hex}", False
        self.timer = threading.Timer(seconds, self._end) if seconds is not None else None

    def _end(self) -> None:
        self.over = True
        self.context.cancelJobsWithTag(self.tag)

    def __enter__(self) -> "Deadline":
        if self.timer:
            self.context.addJobTag(self.tag)
            self.timer.start()
        return self

    def __exit__(self, kind, *_) -> bool:
        if self.timer:
            self.timer.cancel()
            self.context.removeJobTag(self.tag)
        return kind is not None and self.over and issubclass(kind, Exception)


class Measure:
    """Scores of patterns in batches. ``options`` go to the density solver (``level``, ``solver``, ``separable``) or, where
    ``progressive``, to the evaluation (``use_lb``, ``select``, ``batch``, ``cap``). ``shared``: exact histograms by pattern, which
    several measures of one graph fill and read."""

    def __init__(self, g: PropertyGraph, name: str, progressive: bool = False, options: dict | None = None, shared: dict | None = None):
        self.g, self.name, self.options = g, name, options or {}
        self.progressive = progressive and name in ("density", "min_image")
        self.cache: dict = {}
        self.stats = {"verifications": 0, "success": 0}
        self.shared = {} if shared is None else shared
        self._tables: dict = {}  # code: (number, candidates)
        self._made = 0

    def edge(self, row) -> float:
        return float(row.density if self.name == "density" else row.min_image)

    def _exact(self, patterns: dict[int, Pattern]) -> dict[int, dict[int, int]]:
        """Histograms of the patterns whose domains are exact."""
        exact = {i: p for i, p in patterns.items() if exact_domains(p)}
        got = exact_histograms(self.g, {i: p for i, p in exact.items() if p not in self.shared})
        self.shared.update((exact[i], h) for i, h in got.items())
        return {i: self.shared[p] for i, p in exact.items()}

    def upper(self, patterns: list[Pattern]) -> list[float]:
        """Upper bounds from initial candidates; those of patterns that need verification are kept for the evaluation. The others are
        scored by the sets of vertices that pass the same tests, without a row per pattern and vertex."""
        numbered = {self._made + i: p for i, p in enumerate(patterns)}
        self._made += len(patterns)
        sizes = {i: [len(o) for o in p.orbits] for i, p in numbered.items()}
        out = {}
        exact = self._exact(numbered)
        for i, hist in exact.items():
            out[i] = self.cache[numbered[i].code] = float(bounds(hist, hist, sizes[i], self.name)[1])
        if loose := {i: p for i, p in numbered.items() if i not in exact}:
            cand = orbit_candidates(self.g, loose)
            self._tables.update((p.code, (i, cand)) for i, p in loose.items())
            for i, (con, pos, still_open, _) in histograms(cand, loose).items():
                out[i] = float(bounds(con, pos, sizes[i], self.name)[1])
                if not still_open:
                    self.cache[loose[i].code] = out[i]  # nothing left to verify
        return [out[i] for i in numbered]

    def fractional_bounds(self, patterns: list[Pattern], worth) -> list[float]:
        """Least images where domains are exact, else infinity: a vertex's share is at most 1, so no fractional support is above.
        Patterns that are ``worth`` more by that bound are scored, many in a job, as its cost is hardly theirs."""
        hists = self._exact(dict(enumerate(patterns)))
        of = lambda h, p: float(bounds(h, h, [len(o) for o in p.orbits], "min_image")[1])
        out = [of(hists[i], p) if i in hists else float("inf") for i, p in enumerate(patterns)]
        todo = [p for i, p in enumerate(patterns) if i in hists and p.code not in self.cache and worth(out[i])]
        for i in range(0, len(todo), MANY):
            some = todo[i : i + MANY]
            self.cache.update(zip((p.code for p in some), S.fractional_of(self.g, some)))
        return [min(ub, self.cache.get(p.code, ub)) for ub, p in zip(out, patterns)]

    def _progressive(self, patterns: list[Pattern], tau: float) -> list[float]:
        self.upper([p for p in patterns if p.code not in self._tables])
        numbered = {self._tables[p.code][0]: p for p in patterns}
        cand = None
        for table in {id(t): t for _, t in (self._tables[p.code] for p in patterns)}.values():
            cand = table if cand is None else cand.unionByName(table)
        got = evaluate_many(self.g, numbered, int(tau), cand=cand, measure=self.name, **self.options)
        for i, e in got.items():
            self.stats["verifications"] += e.stats["verifications"]
            self.stats["success"] += e.stats["success"]
            if not e.pruned:
                self.cache[numbered[i].code] = float(e.value)
        return [float(got[self._tables[p.code][0]].value) for p in patterns]

    def __call__(self, patterns: list[Pattern], tau: float = 0) -> list[float]:
        """Scores; where ``progressive``, -1 stands for any score of at most ``tau``."""
        need = [p for p in patterns if p.code not in self.cache]
        fresh: dict = {}
        if need:
            if self.name == "fractional":
                got = S.fractional_of(self.g, need)
            elif self.progressive:
                got = self._progressive(need, tau)
            else:
                score = (lambda h, p: S.density_of(h, p, **self.options)) if self.name == "density" else S.min_image_of
                got = [float(score(h, p)) for h, p in zip(S.histograms(self.g, need), need)]
            fresh = {p.code: s for p, s in zip(need, got)}
            if not self.progressive:
                self.cache.update(fresh)
        return [fresh[p.code] if p.code in fresh else self.cache[p.code] for p in patterns]


def _edges(g: PropertyGraph, measure: Measure) -> tuple[list[tuple[float, Pattern]], set, dict]:
    """Edge patterns with scores, label pairs in both directions, and density or image support by label pair."""
    rows = edge_patterns(g).collect()  # a row per label pair
    ps = [Pattern.of((r.la, r.lb), [(0, 1)]) for r in rows]
    scores = measure(ps) if measure.name == "fractional" else [measure.edge(r) for r in rows]
    pairs = {(r.la, r.lb) for r in rows} | {(r.lb, r.la) for r in rows}
    by_pair = {frozenset((r.la, r.lb)): s for r, s in zip(rows, scores)}
    return [(s, from_code(p.code)) for s, p in zip(scores, ps)], pairs, by_pair


@passing()
def mine_topk(g: PropertyGraph, k: int, measure: str = "density", max_edges: int = 3, ties: str = "complete", batch: int = 32, timeout_s: float | None = None, progressive: bool | None = None, options: dict | None = None, shared: dict | None = None) -> Run:
    """Best-first search for the ``k`` patterns of highest support ('density', or 'min_image' as the rival top-k engine does).

    ``progressive`` (the default; fractional supports have no such form, their children are bounded by least images, and those with exact domains scored together): a child's upper bound is the least of its parent's support, its edges' and what
    its initial candidates allow, all children of a step in one job; the heap's best ``batch`` entries are evaluated together by
    growing lower and shrinking upper bounds. Otherwise supports come from all embeddings. ``ties='strict'`` keeps only what
    beats the k-th value, 'complete' also what equals it, and orders answers by support and code. Patterns of support 0 are no
    answers. After ``timeout_s`` running jobs are cancelled and ``stats['complete']`` is False.
    """
    m, run, began = Measure(g, measure, progressive is not False, options, shared), Run(), time.time()
    answers: list = []
    heap: list = []
    tau = lambda: sorted((s for s, _ in answers), reverse=True)[k - 1] if len(answers) >= k else 0.0
    worth = lambda ub: ub > 0 and (ub >= tau() if ties == "complete" else ub > tau())

    def expand(parents: list[tuple[float, Pattern]]) -> None:
        children = []
        for s, p in parents:
            for c in canonical_extensions(p, pairs) if len(p.edges) < max_edges else ():
                run.stats["generated"] += 1
                ub = min([s, *(by_pair[frozenset((c.labels[a], c.labels[b]))] for a, b in c.edges)])
                if worth(ub):
                    children.append((ub, c))
        own = m.upper if m.progressive else (lambda ps: m.fractional_bounds(ps, worth)) if m.name == "fractional" else None
        if own and children:
            children = [(min(ub, least), c) for (ub, c), least in zip(children, own([c for _, c in children]))]
        for ub, c in children:
            if worth(ub):
                heapq.heappush(heap, (-ub, str(c), c))

    with Deadline(g.edges.sparkSession, timeout_s) as deadline:
        edges, pairs, by_pair = _edges(g, m)
        answers = sorted(((s, p) for s, p in edges if s > 0), key=lambda x: (-x[0], str(x[1])))
        if ties == "strict":
            answers = answers[:k]
        expand([(s, p) for s, p in answers if s >= tau()])
        while heap and worth(-heap[0][0]) and not deadline.over:
            some = [heapq.heappop(heap) for _ in range(min(batch, len(heap)))]
            some = [x for x in some if worth(-x[0])]
            run.stats["evaluated"] += len(some)
            run.stats["jobs"] += len({(x[2].n, x[2].edges) for x in some})
            # A pattern that ties with the k-th is an answer of 'complete': only what lies below may be cut off.
            scored = list(zip(m([x[2] for x in some], tau() if ties == "strict" else max(tau() - 1, 0)), (x[2] for x in some)))
            won = []
            for s, p in sorted(scored, key=lambda x: (-x[0], str(x[1]))):
                if s > 0 and worth(s):
                    answers.append((s, p))
                    won.append((s, p))
            if ties == "strict":
                answers = sorted(answers, key=lambda x: (-x[0], str(x[1])))[:k]
            expand(won)
    run.answers = sorted(answers, key=lambda x: (-x[0], str(x[1])))[:k]
    run.stats |= m.stats | {"pruned": run.stats["generated"] - run.stats["evaluated"], "seconds": time.time() - began, "complete": not deadline.over}
    return run


def mine_threshold(g: PropertyGraph, theta: float, measure: str = "min_image", max_edges: int = 3, batch: bool = True, scorer: Measure | None = None, timeout_s: float | None = None, early: bool = False) -> Run:
    """All patterns of support ``theta`` or more: level by level in one job per shape (``batch``), or one pattern a job as the
    classical engine does. ``early``: a pattern is first decided against ``theta`` alone and scored only where it passes. Sound
    for measures that never rise along extensions. After ``timeout_s`` jobs are cancelled and ``stats['complete']`` is False."""
    m, run, began = scorer or Measure(g, measure), Run(), time.time()
    found: list = []
    with Deadline(g.edges.sparkSession, timeout_s) as deadline:
        edges, pairs, _ = _edges(g, m)
        level = [(s, p) for s, p in edges if s >= theta and s > 0]
        found += level
        while level and not deadline.over:
            children = [c for _, p in level if len(p.edges) < max_edges for c in canonical_extensions(p, pairs)]
            run.stats["generated"] += len(children)
            run.stats["evaluated"] += len(children)
            run.stats["jobs"] += len({(c.n, c.edges) for c in children}) if batch else len(children)
            if early and children:
                numbered, least = dict(enumerate(children)), int(-(-theta // 1))
                decided = evaluate_many(g, numbered, least - 1, measure=measure, enough=least)
                children = [c for i, c in numbered.items() if decided[i].value >= least]
            scores = m(children) if batch else [m([c])[0] for c in children]
            level = [(s, c) for s, c in zip(scores, children) if s >= theta and s > 0]
            found += level
    run.answers = sorted(found, key=lambda x: (-x[0], str(x[1])))
    run.stats |= {"seconds": time.time() - began, "complete": not deadline.over}
    return run


def calibrate_threshold(g: PropertyGraph, k: int, measure: str = "min_image", max_edges: int = 3, scorer: Measure | None = None) -> int:
    """The largest whole threshold that still gives ``k`` patterns (0 if none does), by binary search over cached scores."""
    m = scorer or Measure(g, measure)
    edges, _, _ = _edges(g, m)
    lo, hi = 0, int(max((s for s, _ in edges), default=0))
    while lo < hi:
        mid = (lo + hi + 1) // 2
        lo, hi = (mid, hi) if len(mine_threshold(g, mid, measure, max_edges, scorer=m).answers) >= k else (lo, mid - 1)
    return lo


def mine_threshold_topk(g: PropertyGraph, k: int, measure: str = "min_image", max_edges: int = 3, batch: bool = True) -> Run:
    """Threshold engine under the calibrated threshold, sorted and cut to ``k``."""
    m = Measure(g, measure)
    theta = calibrate_threshold(g, k, measure, max_edges, m)
    run = mine_threshold(g, max(theta, 1e-9), measure, max_edges, batch, m)
    run.answers, run.stats["theta"] = run.answers[:k], theta
    return run


@passing()
def mine_topk_greedy(g: PropertyGraph, k: int, max_edges: int = 2, seed: int = 0) -> Run:
    """Top-k by the greedy independent reference; density bounds it from above, so its search order and pruning are sound."""
    m, run, began = Measure(g, "density"), Run(), time.time()
    edges, pairs, _ = _edges(g, m)
    heap = [(-s, str(p), p) for s, p in edges if s > 0]
    heapq.heapify(heap)
    answers: list = []
    while heap and (len(answers) < k or -heap[0][0] >= sorted((s for s, _ in answers), reverse=True)[k - 1]):
        ub, _, p = heapq.heappop(heap)
        run.stats["evaluated"] += 1
        answers.append((float(S.greedy_disjoint(g, p, seed)), p))
        if len(p.edges) < max_edges:
            children = canonical_extensions(p, pairs)
            for s, c in zip(m(children), children):
                if s > 0:
                    heapq.heappush(heap, (-s, str(c), c))
    run.answers = sorted(answers, key=lambda x: (-x[0], str(x[1])))[:k]
    run.stats["seconds"] = time.time() - began
    return run


def mine_bruteforce(g: PropertyGraph, max_edges: int, measure: str = "density") -> list[tuple[float, Pattern]]:
    """Every pattern up to ``max_edges`` with positive support, by unpruned extension and code."""
    m = Measure(g, measure)
    edges, pairs, _ = _edges(g, m)
    level = {p.code: p for s, p in edges if s > 0}
    found = [(s, p) for s, p in edges if s > 0]
    for _ in range(max_edges - 1):
        nxt: dict = {}
        for p in level.values():
            nxt |= all_extensions(p, pairs)
        ps = [from_code(c) for c in nxt]
        kept = [(s, p) for s, p in zip(m(ps), ps) if s > 0]
        found += kept
        level = {p.code: p for _, p in kept}
    return sorted(found, key=lambda x: (-x[0], str(x[1])))
