"""The experiment workloads as DataFrames of measurements; ``python -m patternscope.experiments NAME [SF_DIR]`` prints one."""

from __future__ import annotations

import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph import PropertyGraph
from .operators import index as I
from .operators import metrics as C
from .operators import mine as M
from .operators import supports as S
from .plans.scratch import cut
from .sources.graphs import graph, synthetic_graph

MEASURES = ("density", "min_image", "fractional")
MODELS = ("ba", "er", "ws")


def _graphs(spark: SparkSession, sf_dir: str, names) -> dict[str, PropertyGraph]:
    return {n: graph(spark, sf_dir, n).stored() for n in names}


def synthetic_accuracy(spark: SparkSession, sf_dir: str | None = None, n: int = 1000, k: int = 20, models=MODELS, max_edges: int = 2) -> DataFrame:
    """Overestimation against the greedy and the exact reference on generated graphs: mean per model, measure and reference."""
    out = None
    for model in models:
        g = synthetic_graph(spark, model, n).stored()
        for reference in ("greedy", "exact"):
            rows = C.support_accuracy(g, model, k, MEASURES, reference, max_edges).withColumn("against", F.lit(reference))
            out = rows if out is None else out.unionByName(rows)
    return out.groupBy("graph", "against", "measure").agg(F.round(F.avg("oer"), 6).alias("mean"), F.count("oer").alias("patterns"))


def accuracy_rows(spark: SparkSession, sf_dir: str, names=("g1", "g2", "g3", "g4", "g5", "g9"), k: int = 50, max_edges: int = 3) -> DataFrame:
    """One row per graph, measure and pattern of that measure's own top-k, against the greedy reference."""
    out = None
    for name, g in _graphs(spark, sf_dir, names).items():
        rows = C.support_accuracy(g, name, k, MEASURES, "greedy", max_edges)
        out = rows if out is None else out.unionByName(rows)
    return out


def accuracy_statistics(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    return C.oer_statistics(accuracy_rows(spark, sf_dir, **options))


def family_rows(spark: SparkSession, sf_dir: str, names=("g9",), models=("ws",), n: int = 150, labels: int = 2, k: int = 5, max_edges: int = 4) -> DataFrame:
    """One row per graph, measure and pattern, against the greedy reference, for each measure's ``k`` best patterns of every
    topology family: all patterns up to ``max_edges`` edges are scored, so that stars, trees, cycles and cliques are there too."""
    graphs = _graphs(spark, sf_dir, names) | {m: synthetic_graph(spark, m, n, labels=labels).stored() for m in models}
    rows = []
    for name, g in graphs.items():
        tops = []
        for measure in MEASURES:
            taken: dict = {}
            for s, p in M.mine_bruteforce(g, max_edges, measure):
                family = C.topology(p)
                if taken.setdefault(family, 0) < k:
                    taken[family] += 1
                    tops.append((measure, family, s, p))
        unique = list({p.code: p for *_, p in tops}.values())
        known = dict(zip((p.code for p in unique), S.greedy_disjoint_many(g, unique)))
        rows += [(name, m, str(p), family, float(s), known[p.code]) for m, family, s, p in tops]
    return cut(C.with_oer(spark.createDataFrame(rows, C.ROWS)), "family-rows")


def family_accuracy(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    """Mean overestimation of each topology family and measure."""
    return C.oer_by_family(family_rows(spark, sf_dir, **options))


def index_use(spark: SparkSession, sf_dir: str, names=("g1",), ks=(10, 20, 30, 40, 50), queries: int = 30, max_edges: int = 2, answers: bool = True) -> DataFrame:
    """Pruning of query candidates when the index holds each measure's top-k patterns, and with ``answers`` also each query's
    answers and time."""
    rows, schema = [], "graph string, measure string, k int, qid int, before long, after long, pruning double, answers long, seconds double"
    for name, g in _graphs(spark, sf_dir, names).items():
        asked = I.sample_queries(g, queries)
        for measure in MEASURES:
            best = _topk(g, measure, max(ks), max_edges)
            for k in ks:
                patterns = [p for _, p in best[:k]]
                index = cut(I.build_index(g, patterns), "postings")
                if answers:
                    rows += [(name, measure, k, *r) for r in I.run_queries(g, asked, index, patterns)]
                else:
                    rows += [(name, measure, k, r.qid, r.before, r.after, r.pruning, None, None) for r in I.prune_queries(g, asked, index, patterns).collect()]
    return spark.createDataFrame(rows, schema)


def _topk(g: PropertyGraph, measure: str, k: int, max_edges: int):
    return M.mine_topk(g, k, measure, max_edges).answers


def _engines(g: PropertyGraph, k: int, max_edges: int, with_greedy: bool):
    """Engines by name. Threshold engines get the calibrated threshold, found before the clock starts."""
    theta = max(M.calibrate_threshold(g, k, "min_image", max_edges), 1)
    loose = max(M.calibrate_threshold(g, k, "fractional", max_edges), 1)
    out = {
        "density": lambda: M.mine_topk(g, k, "density", max_edges),
        "threshold": lambda: M.mine_threshold(g, theta, "min_image", max_edges, batch=False),
        "threshold_batched": lambda: M.mine_threshold(g, theta, "min_image", max_edges),
        "threshold_fractional": lambda: M.mine_threshold(g, loose, "fractional", max_edges),
        "topk_min_image": lambda: M.mine_topk(g, k, "min_image", max_edges),
    }
    if with_greedy:
        out["topk_greedy"] = lambda: M.mine_topk_greedy(g, k, max_edges)
    return out


def engine_runtimes(spark: SparkSession, sf_dir: str, names=("g1",), ks=(10, 20, 30, 40, 50), max_edges: int = 2, repeats: int = 3, with_greedy: bool = False) -> DataFrame:
    """Mean seconds of each engine, and its counters, by graph and k; one unmeasured run warms up."""
    rows = []
    for name, g in _graphs(spark, sf_dir, names).items():
        M.mine_topk(g, ks[0], "density", max_edges)
        for k in ks:
            for engine, run in _engines(g, k, max_edges, with_greedy).items():
                runs = [run() for _ in range(repeats)]
                rows.append((name, engine, k, sum(r.stats["seconds"] for r in runs) / repeats, runs[0].stats["evaluated"], runs[0].stats["jobs"], len(runs[0].answers)))
    return spark.createDataFrame(rows, "graph string, engine string, k int, seconds double, evaluated int, jobs int, answers int")


def scalability(spark: SparkSession, sf_dir: str | None = None, sizes=(10_000, 100_000, 1_000_000, 5_000_000), models=MODELS, k: int = 50, max_edges: int = 2) -> DataFrame:
    """Seconds of the density miner by model and number of vertices."""
    return _mined(spark, [(m, n, k) for m in models for n in sizes], max_edges)


def k_sensitivity(spark: SparkSession, sf_dir: str | None = None, n: int = 100_000, ks=(5, 10, 20, 50, 100), models=MODELS, max_edges: int = 2) -> DataFrame:
    """Seconds of the density miner by model and k."""
    return _mined(spark, [(m, n, k) for m in models for k in ks], max_edges)


def _mined(spark: SparkSession, cases: list[tuple], max_edges: int) -> DataFrame:
    rows, built = [], {}
    for model, n, k in cases:
        if (model, n) not in built:
            built = {(model, n): synthetic_graph(spark, model, n).stored()}
        run = M.mine_topk(built[model, n], k, "density", max_edges)
        rows.append((model, n, k, run.stats["seconds"], run.stats["evaluated"], run.stats["pruned"], len(run.answers)))
    return spark.createDataFrame(rows, "model string, n long, k int, seconds double, evaluated int, pruned int, answers int")


#: name: (progressive, options, what it is measured against)
ABLATIONS = {
    "progressive": (True, {}, "progressive"),
    "no_lower_bound": (True, {"use_lb": False}, "progressive"),
    "full": (False, {}, "full"),
    "direct_solver": (False, {"solver": "submodular"}, "full"),
    "no_separability": (False, {"separable": False}, "full"),
    "vertex_level": (False, {"level": "vertex"}, "full"),
}


def ablation(spark: SparkSession, sf_dir: str, names=("g1", "g9"), k: int = 10, max_edges: int = 2, variants=tuple(ABLATIONS)) -> DataFrame:
    """Seconds of the miner with one part of it replaced: by graph, and for all graphs the ratio of summed seconds to the variant
    that has all parts. ``agrees``: the answers' supports are those of the first variant. The lower bound exists only in the
    progressive evaluation; one unmeasured run warms up."""
    seconds: dict = {v: {} for v in variants}
    agrees: dict = {}
    for name, g in _graphs(spark, sf_dir, names).items():
        first = [s for s, _ in M.mine_topk(g, k, "density", max_edges).answers]
        for variant in variants:
            progressive, options, _ = ABLATIONS[variant]
            run = M.mine_topk(g, k, "density", max_edges, progressive=progressive, options=options)
            seconds[variant][name], agrees[variant, name] = run.stats["seconds"], [s for s, _ in run.answers] == first
    rows = [(n, v, s, s / seconds[ABLATIONS[v][2]][n] if ABLATIONS[v][2] in variants else None, agrees[v, n]) for v, of in seconds.items() for n, s in of.items()]
    for base in {ABLATIONS[v][2] for v in variants} & set(variants):
        mine = {v: seconds[v] for v in variants if ABLATIONS[v][2] == base}
        rows += [("all", v, sum(mine[v].values()), ratio, all(agrees[v, n] for n in names)) for v, ratio in C.slowdown(mine, base).items()]
    return spark.createDataFrame(rows, "graph string, variant string, seconds double, ratio double, agrees boolean")


def measure_variants(spark: SparkSession, sf_dir: str, name: str = "g9", k: int = 20, max_edges: int = 2) -> DataFrame:
    """The density measure's top-k patterns rescored by its variants, against the greedy reference."""
    g = graph(spark, sf_dir, name).stored()
    patterns = [p for _, p in M.mine_topk(g, k, "density", max_edges).answers]
    found = S.greedy_disjoint_many(g, patterns)
    rows = [(name, v, str(p), C.topology(p), float(x), n) for p, h, n in zip(patterns, S.histograms(g, patterns), found) for v, x in S.variants_of(h, p).items()]
    return C.with_oer(spark.createDataFrame(rows, C.ROWS))


def case_study(spark: SparkSession, sf_dir: str, name: str = "g1", k: int = 5, max_edges: int = 2) -> DataFrame:
    """Ranks and supports of the top-k lists of the three measures, side by side by pattern."""
    g, out = graph(spark, sf_dir, name).stored(), None
    for m in MEASURES:
        rows = [(str(p), i + 1, float(s)) for i, (s, p) in enumerate(_topk(g, m, k, max_edges))]
        one = spark.createDataFrame(rows, f"code string, rank_{m} int, support_{m} double")
        out = one if out is None else out.join(one, "code", "full_outer")
    return out


EXPERIMENTS = {f.__name__: f for f in (synthetic_accuracy, accuracy_statistics, family_accuracy, index_use, engine_runtimes, scalability, k_sensitivity, ablation, measure_variants, case_study)}


def main() -> None:
    name, sf_dir = sys.argv[1], sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.01"
    spark = SparkSession.builder.config("spark.ui.showConsoleProgress", "false").getOrCreate()
    began = time.time()
    EXPERIMENTS[name](spark, sf_dir).show(1000, truncate=False)
    print(f"{name}: {time.time() - began:.1f} s")


if __name__ == "__main__":
    main()
