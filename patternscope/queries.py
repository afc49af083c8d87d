"""Query catalogue over the given tables, with the oracle SQL of each entry that SQL can express."""

from __future__ import annotations

import uuid
from itertools import product

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import experiments as E
from . import sql as sql_surface
from .operators import index as I
from .operators import metrics as C
from .operators import mine as M
from .operators import supports as S
from .operators import evaluate as V
from .pattern import Pattern, automorphisms, from_code, shape, topology
from .plans.match import shape_embeddings
from .plans.scratch import cut, scratch_dir
from .sources.graphs import SQL, customer_random_graph, customer_random_sql, graph, graph_sql, read, synthetic_graph
from .streaming import edges as X

Q: dict = {}
SQLS: dict[str, str] = {}


def _add(name: str, fn, sql: str | None = None) -> None:
    fn.__name__ = name
    Q[name] = fn
    if sql:
        SQLS[name] = sql


# --- SQL of shapes ---------------------------------------------------------------------------------------------------


def _emb_sql(g: str, name: str) -> str:
    """CTEs up to ``emb(labels, l, u0..)``: a join of adjacency rows, one per pattern edge."""
    p = shape(name)
    edges = sorted(p.edges)
    where = [f"u{a} <> u{b}" for a in range(p.n) for b in range(a)]
    for a in automorphisms(p):
        if a != tuple(range(p.n)):
            where.append("[" + ", ".join(f"l{v}" for v in range(p.n)) + "] <= [" + ", ".join(f"l{v}" for v in a) + "]")
    seen, cols, joins = {}, [], []
    for i, (a, b) in enumerate(edges):
        on = []
        for v, side in ((a, "src"), (b, "dst")):
            if v in seen:
                on.append(f"e{i}.{side} = {seen[v]}")
            else:
                seen[v] = f"e{i}.{side}"
                cols.append(f"e{i}.{side} AS u{v}, e{i}.{side}_label AS l{v}")
        joins.append(f"adj e{i}" + (f" ON {' AND '.join(on)}" if i else ""))
    labels = "array_to_string([" + ", ".join(f"l{v}" for v in range(p.n)) + "], '|')"
    lst = "[" + ", ".join(f"l{v}" for v in range(p.n)) + "]"
    return f"WITH {graph_sql(g)}, emb AS (SELECT {labels} AS labels, {lst} AS l, {', '.join(f'u{v}' for v in range(p.n))} FROM (SELECT {', '.join(cols)} FROM {' JOIN '.join(joins)}) WHERE {' AND '.join(where)})"


def _cov_sql(g: str, name: str) -> str:
    p = shape(name)
    roles = " UNION ALL ".join(f"SELECT labels, u{v} AS v, {1 << v} AS bit FROM emb" for v in range(p.n))
    return (
        f"{_emb_sql(g, name)}, pv AS (SELECT labels, v, bit_or(bit) AS mask FROM ({roles}) GROUP BY labels, v), hist AS (SELECT labels, mask, count(*) AS cnt FROM pv GROUP BY labels, mask), "
        f"sub AS (SELECT unnest(range(1, {1 << p.n}))::INTEGER AS u_mask), "
        "cov AS (SELECT labels, u_mask, sum(cnt)::BIGINT AS f, bit_count(u_mask)::INTEGER AS size FROM hist JOIN sub ON (mask & u_mask) <> 0 GROUP BY labels, u_mask)"
    )


def _density_sql(g: str, name: str) -> str:
    return (
        f"{_cov_sql(g, name)}, ranked AS (SELECT *, row_number() OVER (PARTITION BY labels ORDER BY f / size, size, f) AS rn FROM cov), n AS (SELECT labels, count(*) AS embeddings FROM emb GROUP BY labels), "
        "mi AS (SELECT labels, min(f) AS min_image FROM cov WHERE size = 1 GROUP BY labels) "
        "SELECT labels, embeddings, min_image, f // size AS density, f AS rho_num, size::BIGINT AS rho_den FROM ranked JOIN n USING (labels) JOIN mi USING (labels) WHERE rn = 1"
    )


def _orbit_sql(name: str) -> list[str]:
    p, out = shape(name), []
    for v in range(p.n):
        terms = [f"{1 << v}"]
        for a in automorphisms(p):
            same = " AND ".join(f"l[{w + 1}] = l[{a[w] + 1}]" for w in range(p.n) if a[w] != w) or "true"
            terms.append(f"(CASE WHEN {same} THEN {1 << a[v]} ELSE 0 END)")
        out.append("(" + " | ".join(terms) + ")")
    return out


def _variants_sql(g: str, name: str) -> str:
    p = shape(name)
    orbit = " UNION ALL ".join(f"SELECT labels, {m} AS u_mask FROM lab" for m in _orbit_sql(name))
    return (
        f"{_cov_sql(g, name)}, lab AS (SELECT DISTINCT labels, l FROM emb), orb AS ({orbit}), "
        f"w AS (SELECT labels, round(sum(f / size) / {p.n}, 6) AS orbit_weighted FROM orb JOIN cov USING (labels, u_mask) GROUP BY labels) "
        f'SELECT c.labels, floor(min(f / size))::BIGINT AS "full", round(avg(f / size), 6) AS average, round(max(f) FILTER (size = {p.n}) / {p.n}, 6) AS full_set, any_value(orbit_weighted) AS orbit_weighted, min(f) FILTER (size = 1) AS singleton FROM cov c JOIN w USING (labels) GROUP BY c.labels'
    )


def _img_sql(g: str, name: str) -> str:
    p = shape(name)
    return f"{_emb_sql(g, name)}, img AS (" + " UNION ".join(f"SELECT labels, {v} AS u, u{v} AS v FROM emb" for v in range(p.n)) + ")"


def _fractional_sql(g: str, name: str) -> str:
    p = shape(name)
    arcs = ", ".join(f"({a}, {b})" for a in range(p.n) for b in sorted(p.neighbours[a]))

    def one(w: str) -> str:
        return f"SELECT labels, round(min(s), 6) AS fr FROM (SELECT labels, u, sum(s) AS s FROM (SELECT labels, u, v, min(s) AS s FROM (SELECT labels, u, v, x, least(1.0::DOUBLE, sum(1::DOUBLE / {w})) AS s FROM near GROUP BY ALL) GROUP BY ALL) GROUP BY ALL) GROUP BY labels"

    return (
        f"{_img_sql(g, name)}, arcs(u, x) AS (VALUES {arcs}), prof AS (SELECT src, dst_label, count(*) AS c FROM adj GROUP BY ALL), "
        "near AS (SELECT i.labels, i.u, i.v, a.x, e.dst AS y, c AS wl, count(*) OVER (PARTITION BY i.labels, i.u, a.x, e.dst) AS wi FROM img i JOIN arcs a ON a.u = i.u JOIN adj e ON e.src = i.v JOIN img j ON j.labels = i.labels AND j.u = a.x AND j.v = e.dst JOIN prof ON prof.src = e.dst AND prof.dst_label = e.src_label), "
        f"a AS ({one('wl')}), b AS ({one('wi')}) SELECT labels, a.fr AS fractional_label, b.fr AS fractional_image FROM a JOIN b USING (labels)"
    )


def _merged_sql(g: str, name: str) -> str:
    p = shape(name)
    parts = " UNION ALL ".join(f"SELECT labels, {m} AS orbit, list_sort(list_filter([{', '.join(f'u{v}' for v in range(p.n))}], lambda x, i: ({m} >> (i - 1)::INTEGER) & 1 = 1)) AS s FROM emb" for m in _orbit_sql(name))
    return f"{_emb_sql(g, name)}, sets AS (SELECT DISTINCT labels, orbit, s FROM ({parts})) SELECT labels, min(n) AS merged FROM (SELECT labels, orbit, count(*) AS n FROM sets GROUP BY ALL) GROUP BY labels"


EDGE_SQL = (
    "sides AS (SELECT src_label AS la, dst_label AS lb, count(DISTINCT src) AS n, count(DISTINCT dst) AS m FROM adj GROUP BY ALL), "
    "ep AS (SELECT la, lb, n AS img_a, m AS img_b, least(n, m) AS min_image, CASE WHEN la = lb THEN n // 2 ELSE least(n, m) END AS density FROM sides WHERE la <= lb)"
)


def _topk_sql(g: str, measure: str, k: int) -> str:
    """Edges and wedges by support, ties by code."""
    body = _cov_sql(g, "wedge")[len("WITH ") :]
    value = "floor(min(f / size))::BIGINT" if measure == "density" else "min(f) FILTER (size = 1)"
    # The code of a wedge starts at its least label: an end, or the centre.
    code = (
        "CASE WHEN least(l[1], l[3]) <= l[2] THEN '0:' || least(l[1], l[3]) || '-1:' || l[2] || ' 1:' || l[2] || '-2:' || greatest(l[1], l[3]) "
        "ELSE '0:' || l[2] || '-1:' || l[1] || ' 0:' || l[2] || '-2:' || l[3] END"
    )
    return (
        f"WITH {body}, {EDGE_SQL}, lab AS (SELECT DISTINCT labels, l FROM emb), ws AS (SELECT labels, {value} AS s FROM cov GROUP BY labels), "
        f"al AS (SELECT '0:' || la || '-1:' || lb AS code, 1 AS n_edges, {measure} AS s FROM ep UNION ALL SELECT {code}, 2, s FROM ws JOIN lab USING (labels)) "
        f"SELECT row_number() OVER (ORDER BY s DESC, code)::INTEGER AS rank, code, n_edges, s::DOUBLE AS support, 'path' AS family FROM al WHERE s > 0 QUALIFY rank <= {k}"
    )


#: The part types of the tables.
TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
#: The roles of the conversations.
ROLES = ("assistant", "system", "user")


def _codes_sql(name: str, names: tuple[str, ...] = TYPES) -> str:
    """Rows (labels, code, n_edges, family) of every labelling of a shape over ``names``."""
    p, rows = shape(name), []
    for labels in product(names, repeat=p.n):
        if all(labels <= tuple(labels[a[v]] for v in range(p.n)) for a in automorphisms(p)):
            q = Pattern.of(labels, p.edges)
            rows.append(f"('{'|'.join(labels)}','{q}',{len(p.edges)},'{topology(q)}')")
    return f"SELECT * FROM (VALUES {','.join(rows)}) t(labels, code, n_edges, family)"


def _topk_shapes_sql(g: str, measure: str, k: int, shapes: tuple[str, ...], names: tuple[str, ...] = TYPES) -> str:
    """The k best labellings of several shapes, ties by code."""
    value = "floor(min(f / size))::BIGINT" if measure == "density" else "min(f) FILTER (size = 1)"
    parts = [f"SELECT code, n_edges, s, family FROM (SELECT labels, {value} AS s FROM ({_cov_sql(g, n)} SELECT * FROM cov) GROUP BY labels) JOIN ({_codes_sql(n, names)}) USING (labels)" for n in shapes]
    return f"SELECT row_number() OVER (ORDER BY s DESC, code)::INTEGER AS rank, code, n_edges, s::DOUBLE AS support, family FROM ({' UNION ALL '.join(parts)}) WHERE s > 0 QUALIFY rank <= {k}"


def _fractional_all_sql(g: str, theta: float, names: tuple[str, ...] = TYPES) -> str:
    """Edges and wedges of fractional support ``theta`` or more."""
    parts = [f"SELECT code, n_edges, fractional_label AS s, family FROM ({_fractional_sql(g, n)}) JOIN ({_codes_sql(n, names)}) USING (labels)" for n in ("edge", "wedge")]
    return f"SELECT row_number() OVER (ORDER BY s DESC, code)::INTEGER AS rank, code, n_edges, s::DOUBLE AS support, family FROM ({' UNION ALL '.join(parts)}) WHERE s >= {theta}"


def _independent_sql(shapes: tuple[str, ...]) -> str:
    """Common table expressions up to ``mis(code, vertex, edge)``: the most occurrences in the conversations without a common turn,
    and without a common step. Occurrences are windows of one length on a line, where taking the earliest that still fits is optimal."""
    codes = " UNION ALL ".join(_codes_sql(n, ROLES) for n in shapes)
    parts = []
    for n in (shape(x).n for x in shapes):
        turns = [f"lead(role, {i}) OVER w" for i in range(n)]
        parts.append(
            f"SELECT least(f, r) AS labels, {n} AS n, conv_id, i AS s FROM (SELECT conv_id, i, concat_ws('|', {', '.join(turns)}) AS f, concat_ws('|', {', '.join(turns[::-1])}) AS r, {turns[-1]} AS final "
            "FROM pos WINDOW w AS (PARTITION BY conv_id ORDER BY i)) WHERE final IS NOT NULL"
        )
    return (
        f"pos AS (SELECT conv_id, role, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS i FROM conversations), codes AS ({codes}), win AS (SELECT code, n, conv_id, s FROM ({' UNION ALL '.join(parts)}) JOIN codes USING (labels)), "
        "rules(rule, less) AS (VALUES ('vertex', 0), ('edge', 1)), nxt AS (SELECT rule, a.code, a.conv_id, a.s, min(b.s) AS t FROM rules, win a JOIN win b ON a.code = b.code AND a.conv_id = b.conv_id AND b.s >= a.s + a.n - less GROUP BY ALL), "
        "chain AS (SELECT rule, code, conv_id, min(s) AS s FROM rules, win GROUP BY ALL UNION ALL SELECT c.rule, c.code, c.conv_id, t FROM chain c JOIN nxt ON nxt.rule = c.rule AND nxt.code = c.code AND nxt.conv_id = c.conv_id AND nxt.s = c.s), "
        "mis AS (SELECT code, count(*) FILTER (rule = 'vertex') AS vertex, count(*) FILTER (rule = 'edge') AS edge FROM chain GROUP BY code)"
    )


def _accuracy_sql(k: int) -> str:
    """Rows of the overestimation of each measure's own k best edges and wedges of the conversations."""
    tops = {m: _topk_shapes_sql("g9", m, k, ("edge", "wedge"), ROLES) for m in ("density", "min_image")}
    tops["fractional"] = f"SELECT * FROM ({_fractional_all_sql('g9', 1e-9, ROLES)}) WHERE rank <= {k}"
    parts = [f"SELECT 'g9' AS graph, '{m}' AS measure, code, family, support AS sigma FROM ({t})" for m, t in tops.items()]
    return f"WITH RECURSIVE {_independent_sql(('edge', 'wedge'))}, tops AS ({' UNION ALL '.join(parts)}) SELECT tops.*, vertex AS reference, (sigma - vertex) / sigma AS oer FROM tops JOIN mis USING (code)"


# --- builders, supports ----------------------------------------------------------------------------------------------

for _g in SQL:
    _with = f"WITH {graph_sql(_g)} "
    _add(f"{_g}_edges", lambda s, d, g=_g: graph(s, d, g).edges, _with + "SELECT * FROM edges")
    _add(f"{_g}_vertices", lambda s, d, g=_g: graph(s, d, g).vertices.select("v", "label"), _with + "SELECT v, label FROM vertices")
    _add(f"{_g}_label_pairs", lambda s, d, g=_g: graph(s, d, g).label_pairs(), _with + "SELECT src_label, dst_label, count(*) AS edges FROM adj GROUP BY ALL")
    _add(f"{_g}_degree_profile", lambda s, d, g=_g: graph(s, d, g).degrees().groupBy("label", "degree").agg(F.count("*").alias("vertices")), _with + "SELECT label, degree, count(*) AS vertices FROM (SELECT src, src_label AS label, count(*) AS degree FROM adj GROUP BY ALL) GROUP BY label, degree")
    _add(f"{_g}_edge_patterns", lambda s, d, g=_g: M.edge_patterns(graph(s, d, g)), f"WITH {graph_sql(_g)}, {EDGE_SQL} SELECT * FROM ep")

for _g, _shapes in {"g1": ("edge", "wedge", "path4", "star3", "triangle", "square", "paw", "k4"), "g9": ("wedge", "path4"), "g5": ("edge",)}.items():
    for _n in _shapes:
        _add(f"{_g}_{_n}_density", lambda s, d, g=_g, n=_n: S.shape_supports(graph(s, d, g), n), _density_sql(_g, _n))
        _add(f"{_g}_{_n}_embeddings", lambda s, d, g=_g, n=_n: shape_embeddings(graph(s, d, g), shape(n)).groupBy("labels").agg(F.count("*").alias("cnt")), _emb_sql(_g, _n) + " SELECT labels, count(*) AS cnt FROM emb GROUP BY labels")
for _n in ("wedge", "path4", "triangle"):
    _add(f"g1_{_n}_images", lambda s, d, n=_n: S.shape_images(graph(s, d, "g1"), n), _img_sql("g1", _n) + " SELECT labels, u, count(*) AS size FROM img GROUP BY labels, u")
    _add(f"g1_{_n}_coverage", lambda s, d, n=_n: S.coverage_sizes(S.coverage_histogram(shape_embeddings(graph(s, d, "g1"), shape(n)), "labels", shape(n).n), "labels", shape(n).n), _cov_sql("g1", _n) + " SELECT * FROM cov")
    _add(f"g1_{_n}_variants", lambda s, d, n=_n: S.shape_variants(graph(s, d, "g1"), n), _variants_sql("g1", _n))
    _add(f"g1_{_n}_fractional", lambda s, d, n=_n: S.shape_fractional(graph(s, d, "g1"), n), _fractional_sql("g1", _n))
    _add(f"g1_{_n}_merged_image", lambda s, d, n=_n: S.shape_merged_image(graph(s, d, "g1"), n), _merged_sql("g1", _n))


# --- solvers, bounds, progressive evaluation -------------------------------------------------------------------------


def _labelled(name: str, labels: str) -> Pattern:
    return Pattern.of(labels.split("|"), shape(name).edges)


def _solver(spark: SparkSession, sf_dir: str, name: str, **options) -> DataFrame:
    """Every labelling of a shape on G1 by a driver-side solver; the histograms come from one job."""
    p = shape(name)
    rows = S.coverage_histogram(shape_embeddings(graph(spark, sf_dir, "g1"), p), "labels", p.n).collect()  # 2^n rows per labelling
    hists: dict = {}
    for r in rows:
        hists.setdefault(r.labels, {})[r.mask] = r.cnt
    return spark.createDataFrame([(k, S.density_of(h, _labelled(name, k), **options)) for k, h in hists.items()], "labels string, density long")


for _n in ("wedge", "path4", "triangle"):
    _sql = f"SELECT labels, density FROM ({_density_sql('g1', _n)})"
    for _key, _opt in {"orbit": {}, "vertex": {"level": "vertex"}, "noseparability": {"separable": False}, "flow": {"solver": "flow"}, "submodular": {"solver": "submodular"}}.items():
        _add(f"g1_{_n}_{_key}_density", lambda s, d, n=_n, o=_opt: _solver(s, d, n, **o), _sql)


def bounds_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bounds by round of a path of four vertices of one label, in batches of 16."""
    e = V.evaluate(graph(spark, sf_dir, "g1").stored(), _labelled("path4", "LARGE|LARGE|LARGE|LARGE"), -1, batch=16)
    return spark.createDataFrame(e.trace, "round int, lb long, ub long, confirmed long, remaining long")


def _labellings(g, name: str) -> dict[int, Pattern]:
    """Every labelling of a shape whose label pairs occur, in the arrangement that ``shape_embeddings`` names."""
    p = shape(name)
    pairs = {(r.src_label, r.dst_label) for r in g.label_pairs().collect()}
    names = sorted({a for a, _ in pairs})
    found = [x for x in product(names, repeat=p.n) if all((x[a], x[b]) in pairs for a, b in p.edges) and all(x <= tuple(x[a[v]] for v in range(p.n)) for a in automorphisms(p))]
    return {i: Pattern.of(x, p.edges) for i, x in enumerate(found)}


def progressive(spark: SparkSession, sf_dir: str, name: str, measure: str = "density", **options) -> DataFrame:
    """Supports of every labelling of a shape by bounds alone, without an embedding table."""
    g = graph(spark, sf_dir, "g1").stored()
    ps = _labellings(g, name)
    rows = [("|".join(ps[i].labels), e.value) for i, e in V.evaluate_many(g, ps, measure=measure, **options).items() if not e.pruned]
    return spark.createDataFrame(rows, f"labels string, {measure} long")


def domain_sizes(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Sizes of the candidate domains of every labelling of a shape at their fixpoint."""
    g = graph(spark, sf_dir, "g1").stored()
    ps = _labellings(g, name)
    label = F.create_map(*(F.lit(x) for i, p in ps.items() for x in (i, "|".join(p.labels))))
    return V.candidate_domains(g, ps, None).groupBy("pid", "u").agg(F.count("*").alias("size")).select(label[F.col("pid")].alias("labels"), "u", "size")


def upper_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Upper bounds of every wedge labelling from neighbour-label counts, and from swept domains."""
    g, rows = graph(spark, sf_dir, "g1").stored(), {}
    ps = _labellings(g, "wedge")
    for sweeps in (0, 1):
        for i, (_, pos, _, _) in V.histograms(V.orbit_candidates(g, ps, sweeps), ps).items():
            rows.setdefault(i, []).append(V.bounds({}, pos, [len(o) for o in ps[i].orbits])[1])
    return spark.createDataFrame([("|".join(ps[i].labels), *ub) for i, ub in rows.items() if ub[0] > 0], "labels string, ub_counts long, ub_swept long")


_add("g1_bounds_trace", bounds_trace)
for _n in ("wedge", "triangle"):
    _add(f"g1_{_n}_progressive", lambda s, d, n=_n: progressive(s, d, n, sweeps=1 if n == "triangle" else 0), f"SELECT labels, density FROM ({_density_sql('g1', _n)}) WHERE density > 0")
_add("g1_wedge_progressive_image", lambda s, d: progressive(s, d, "wedge", "min_image"), f"SELECT labels, min_image FROM ({_density_sql('g1', 'wedge')}) WHERE min_image > 0")
# For wedges the fixpoint is the image, so the oracle counts images.
_add("g1_wedge_domains", lambda s, d: domain_sizes(s, d, "wedge"), _img_sql("g1", "wedge") + " SELECT labels, u, count(*) AS size FROM img GROUP BY labels, u")
_add("g1_upper_bounds", upper_bounds)

# --- mining ----------------------------------------------------------------------------------------------------------

for _g in ("g1", "g3", "g4", "g5", "g9"):
    for _m in ("density", "min_image"):
        _add(f"{_g}_topk_{_m}", lambda s, d, g=_g, m=_m: M.mine_topk(graph(s, d, g).stored(), 20, m, 2).frame(s), _topk_sql(_g, _m, 20))
_add("g1_topk_density_3", lambda s, d: M.mine_topk(graph(s, d, "g1").stored(), 40, "density", 3).frame(s), _topk_shapes_sql("g1", "density", 40, ("edge", "wedge", "path4", "star3", "triangle")))
_add("g1_topk_strict", lambda s, d: M.mine_topk(graph(s, d, "g1").stored(), 20, "density", 3, ties="strict").frame(s))
_add("g1_threshold_min_image", lambda s, d: M.mine_threshold(graph(s, d, "g1").stored(), 100, "min_image", 2).frame(s), f"SELECT * FROM ({_topk_sql('g1', 'min_image', 100000)}) WHERE support >= 100")
_add("g1_threshold_fractional", lambda s, d: M.mine_threshold(graph(s, d, "g1").stored(), 80, "fractional", 2).frame(s), _fractional_all_sql("g1", 80))
_add("g1_threshold_early", lambda s, d: M.mine_threshold(graph(s, d, "g1").stored(), 140, "min_image", 2, early=True).frame(s), f"SELECT * FROM ({_topk_sql('g1', 'min_image', 100000)}) WHERE support >= 140")
_add("g1_threshold_calibrated", lambda s, d: M.mine_threshold_topk(graph(s, d, "g1").stored(), 20, "min_image", 2).frame(s), _topk_sql("g1", "min_image", 20))
_add("g9_topk_greedy", lambda s, d: M.mine_topk_greedy(graph(s, d, "g9").stored(), 5, 2).frame(s))

# --- independent sets, accuracy --------------------------------------------------------------------------------------


def support_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Greedy <= exact <= density <= min-image on the conversation paths."""
    g = graph(spark, sf_dir, "g9").stored()
    top = M.mine_topk(g, 6, "density", 3).answers
    ps = [p for _, p in top]
    rows = []
    for (s, p), a, b, h in zip(top, S.greedy_disjoint_many(g, ps), S.mis_exact_many(g, ps), S.histograms(g, ps)):
        c = S.min_image_of(h, p)
        rows.append((str(p), a, b, int(s), c, C.check_order(b, a, int(s), c)))
    return spark.createDataFrame(rows, "code string, greedy long, mis long, density long, min_image long, ok boolean")


def _accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return C.support_accuracy(graph(spark, sf_dir, "g9").stored(), "g9", k=6, reference="exact", max_edges=2)


def independent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact independent supports of the best conversation paths of up to three edges, by common vertex and by common edge."""
    g = graph(spark, sf_dir, "g9").stored()
    top = M.mine_topk(g, 10, "density", 3).answers
    ps = [p for _, p in top]
    rows = [(i, str(p), int(s), a, b) for i, ((s, p), a, b) in enumerate(zip(top, S.mis_exact_many(g, ps), S.mis_exact_many(g, ps, conflict="edge")), 1)]
    return spark.createDataFrame(rows, "rank int, code string, density long, vertex long, edge long")


def conflict_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact independent supports of the conversation paths under the three conflict rules."""
    g = graph(spark, sf_dir, "g9").stored()
    ps = [p for _, p in M.mine_topk(g, 6, "density", 2).answers]
    rows = list(zip(map(str, ps), *(S.mis_exact_many(g, ps, conflict=c) for c in ("vertex", "harmful", "edge"))))
    return spark.createDataFrame(rows, "code string, vertex long, harmful long, edge long")


def sql_wedge_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The wedge support written as SQL text over the registered functions."""
    sql_surface.register(spark, graph(spark, sf_dir, "g1"))
    return spark.sql(sql_surface.WEDGE_DENSITY)


_add("g9_support_order", support_order)
_add("g9_conflict_rules", conflict_rules)
_add("g9_independent", independent, f"WITH RECURSIVE {_independent_sql(('edge', 'wedge', 'path4'))} SELECT rank, t.code, support::BIGINT AS density, vertex, edge FROM ({_topk_shapes_sql('g9', 'density', 10, ('edge', 'wedge', 'path4'), ROLES)}) t JOIN mis ON mis.code = t.code")
_add("sql_wedge_density", sql_wedge_density, f"SELECT split_part(labels, '|', 2) AS centre, split_part(labels, '|', 1) AS ends, density FROM ({_density_sql('g1', 'wedge')}) WHERE split_part(labels, '|', 1) = split_part(labels, '|', 3)")
_add("g9_oer", lambda s, d: _accuracy(s, d).withColumns({c: F.round(c, 6) for c in ("sigma", "oer")}), f"SELECT * REPLACE (round(sigma, 6) AS sigma, round(oer, 6) AS oer) FROM ({_accuracy_sql(6)})")
_add("g9_oer_stats", lambda s, d: C.oer_statistics(_accuracy(s, d)), f"SELECT graph, measure, round(avg(oer), 6) AS mean, round(stddev_pop(oer), 6) AS std, round(quantile_cont(oer, 0.5), 6) AS p50, round(quantile_cont(oer, 0.9), 6) AS p90, count(*) AS patterns, count(oer) AS counted FROM ({_accuracy_sql(6)}) GROUP BY graph, measure")
_FAMILIES: dict = {}


def _families(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of all topology families, mined once a session for the three reports on them."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _FAMILIES:
        _FAMILIES[key] = E.family_rows(spark, sf_dir, names=(), n=60, labels=1)
    return _FAMILIES[key]


_add("oer_by_family", lambda s, d: C.oer_by_family(_families(s, d)))
_add("oer_cube", lambda s, d: C.oer_cube(_families(s, d)))
_add("oer_rollup", lambda s, d: C.oer_rollup(_families(s, d)))
_add("family_std", lambda s, d: C.cross_family_std(_families(s, d)))


def rank_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "g1").stored()
    return C.rank_difference(M.mine_topk(g, 5, "density", 2).frame(spark), M.mine_topk(g, 5, "min_image", 2).frame(spark))


_add("rank_difference", rank_difference, f"WITH a AS ({_topk_sql('g1', 'density', 5)}), b AS ({_topk_sql('g1', 'min_image', 5)}) SELECT coalesce(a.code, b.code) AS code, a.rank AS rank_a, b.rank AS rank_b FROM a FULL JOIN b ON a.code = b.code")


# --- index -----------------------------------------------------------------------------------------------------------


def query_pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "g1").stored()
    patterns = [p for _, p in M.mine_topk(g, 10, "density", 2).answers]
    return I.prune_queries(g, I.sample_queries(g, 30), cut(I.build_index(g, patterns), "postings"), patterns)


def query_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers of ten queries on the candidates that the index leaves, and their time."""
    g = graph(spark, sf_dir, "g1").stored()
    patterns = [p for _, p in M.mine_topk(g, 10, "density", 2).answers]
    index = cut(I.build_index(g, patterns), "postings")
    return spark.createDataFrame(I.run_queries(g, I.sample_queries(g, 10), index, patterns), "qid int, before long, after long, pruning double, answers long, seconds double")


_add("g1_query_pruning", query_pruning)
_add("g1_query_answers", query_answers)
_add("g1_index_postings", lambda s, d: I.build_index(graph(s, d, "g1"), [from_code(Pattern.of(("MEDIUM", "STANDARD"), [(0, 1)]).code)]), f"WITH {graph_sql('g1')} SELECT DISTINCT '0:MEDIUM-1:STANDARD' AS code, CASE WHEN src_label = 'MEDIUM' THEN 0 ELSE 1 END::INTEGER AS orbit, src AS v FROM adj WHERE (src_label, dst_label) IN (('MEDIUM', 'STANDARD'), ('STANDARD', 'MEDIUM'))")

# --- experiments: settings that end in a minute or two on one machine; the published ones are the defaults of ``experiments`` --

_add("exp_accuracy_statistics", lambda s, d: E.accuracy_statistics(s, d, names=("g1", "g3", "g9"), k=50, max_edges=2))
_add("exp_synthetic_accuracy", lambda s, d: E.synthetic_accuracy(s, d, models=("ws",)))
_add("exp_measure_variants", lambda s, d: E.measure_variants(s, d))
_add("exp_case_study", lambda s, d: E.case_study(s, d))
_add("exp_ablation", lambda s, d: E.ablation(s, d))
_add("exp_engine_runtimes", lambda s, d: E.engine_runtimes(s, d, names=("g9",), ks=(5,), repeats=1, with_greedy=True))
_add("exp_index_use", lambda s, d: E.index_use(s, d, ks=(10, 50), answers=False))
_add("exp_scalability", lambda s, d: E.scalability(s, d, sizes=(1_000, 10_000), k=20, models=("er", "ws")))
_add("exp_k_sensitivity", lambda s, d: E.k_sensitivity(s, d, n=10_000, ks=(5, 20, 50), models=("er",)))

# --- synthetic graphs ------------------------------------------------------------------------------------------------


def _summary(g) -> DataFrame:
    return g.degrees().agg(F.count("*").alias("n"), (F.sum("degree") / 2).cast("long").alias("edges"), F.max("degree").alias("max_degree"))


_add("synth_ba_summary", lambda s, d: _summary(synthetic_graph(s, "ba", 1000)))
for _m in ("er", "ws"):
    _add(f"synth_{_m}_summary", lambda s, d, m=_m: _summary(customer_random_graph(s, d, m)), f"WITH {customer_random_sql(_m)}, deg AS (SELECT v, count(*) AS degree FROM (SELECT src AS v FROM und UNION ALL SELECT dst FROM und) GROUP BY v) SELECT count(*) AS n, (sum(degree) / 2)::BIGINT AS edges, max(degree) AS max_degree FROM deg")

# --- streaming -------------------------------------------------------------------------------------------------------


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream, its wall-clock times as instants of the session's time zone."""
    table = read(spark, sf_dir, "events")
    rows = spark.readStream.schema(table.schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir.rstrip("/"))
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def stream_edge_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = X.run_available(spark, X.endpoint_counts(_events(spark, sf_dir)), f"ends_{uuid.uuid4().hex}", "update", ("event_type", "user_id"))
    return X.edge_supports(counts).withColumn("img_event", F.col("img_event").cast("long"))


def _stream_windows(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    mode, keys = ("complete", ()) if kind == "session" else ("update", ("start", "end", "event_type"))
    return X.run_available(spark, X.windowed(_events(spark, sf_dir), kind), f"windows_{uuid.uuid4().hex}", mode, keys)


_add("stream_edge_patterns", stream_edge_patterns, "SELECT event_type, sum(n)::BIGINT AS img_event, count(*) AS img_user, least(sum(n)::BIGINT, count(*)) AS min_image FROM (SELECT event_type, user_id, count(*) AS n FROM events GROUP BY ALL) GROUP BY event_type")
def _clock(df: DataFrame) -> DataFrame:
    for c in ("start", "end"):
        df = df.withColumn(c, F.date_format(c, "yyyy-MM-dd HH:mm:ss"))
    return df


_STAMP = "strftime({}, '%Y-%m-%d %H:%M:%S')"
_add("stream_windows", lambda s, d: _clock(_stream_windows(s, d, "tumbling")), f"SELECT {_STAMP.format('h')} AS start, {_STAMP.format('h + INTERVAL 1 HOUR')} AS \"end\", event_type, count(*) AS n FROM (SELECT date_trunc('hour', ts) AS h, event_type FROM events) GROUP BY ALL")
_add("stream_sliding", lambda s, d: _clock(_stream_windows(s, d, "sliding")), f"SELECT {_STAMP.format('h')} AS start, {_STAMP.format('h + INTERVAL 1 HOUR')} AS \"end\", event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS h, event_type FROM events, range(0, 4) t(k)) GROUP BY ALL")
_add("stream_sessions", lambda s, d: _clock(_stream_windows(s, d, "session")), f"""
WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, {_STAMP.format('min(ts)')} AS start, {_STAMP.format('max(ts) + INTERVAL 30 MINUTE')} AS "end", count(*) AS n FROM s GROUP BY user_id, k""")


def stream_accepted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event stream with every seventh event sent twice: what deduplication lets through."""
    ev = read(spark, sf_dir, "events")
    ev = ev.withColumn("ts", F.col("ts").cast("timestamp"))
    path = f"{scratch_dir(spark)}/events-{uuid.uuid4().hex}"
    ev.unionByName(ev.filter("event_id % 7 = 0")).repartition(1).sortWithinPartitions("ts").write.parquet(path)
    return X.accepted(spark, path, ev.schema)


_add("stream_accepted", stream_accepted, "SELECT event_type, count(*) AS events FROM events GROUP BY event_type")



def stream_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best patterns of events and their users after the last of three micro-batches, mined again after every second."""
    ev = read(spark, sf_dir, "events")
    path = f"{scratch_dir(spark)}/events-{uuid.uuid4().hex}"
    ev.repartitionByRange(3, "event_id").write.parquet(path)
    found = X.mined(spark, X.user_edges(X.event_stream(spark, path, ev.schema)), f"topk-{uuid.uuid4().hex}", 20, every=2)
    return found.join(F.broadcast(found.agg(F.max("batch").alias("batch"))), "batch").drop("batch")


_add("stream_topk", stream_topk, _topk_sql("g3u", "density", 20))

# --- joins by range and by time, set operations ------------------------------------------------------------------------


def last_order_before(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each shipped line of a customer the customer's latest order up to the day of shipment: an as-of join as one union, one
    sort within the customer and a running last value, so no pair of rows is ever built."""
    o = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.col("o_orderdate").cast("date").alias("day"))
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_shipdate").cast("date").alias("day"))
    ships = li.join(o.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).select("o_custkey", "day", F.lit(1).alias("kind"), F.lit(None).cast("date").alias("ordered")).distinct()
    rows = ships.unionByName(o.select("o_custkey", "day", F.lit(0).alias("kind"), F.col("day").alias("ordered")))
    before = Window.partitionBy("o_custkey").orderBy("day", "kind").rowsBetween(Window.unboundedPreceding, 0)
    found = rows.withColumn("last", F.last("ordered", ignorenulls=True).over(before)).filter("kind = 1")
    return found.groupBy("o_custkey").agg(F.count("*").alias("days"), F.count("last").alias("found"), F.sum(F.date_diff("day", "last")).cast("long").alias("gap"))


_add("asof_last_order", last_order_before, """
WITH o AS (SELECT o_orderkey, o_custkey, o_orderdate::DATE AS day FROM orders), s AS (SELECT DISTINCT o_custkey, l_shipdate::DATE AS day FROM lineitem JOIN o ON l_orderkey = o_orderkey),
f AS (SELECT s.o_custkey, s.day, max(o.day) AS last FROM s LEFT JOIN o ON o.o_custkey = s.o_custkey AND o.day <= s.day GROUP BY ALL)
SELECT o_custkey, count(*) AS days, count(last) AS found, sum(day - last)::BIGINT AS gap FROM f GROUP BY o_custkey""")


def value_bands(spark: SparkSession, sf_dir: str, width: int = 5) -> DataFrame:
    """Events by the band of values that they lie in: a range join through the band's number, an equi-join on executors."""
    ev = read(spark, sf_dir, "events").select("event_type", "value", F.floor(F.col("value") / width).cast("long").alias("band"))
    low = F.col("id") * width
    bands = spark.range(0, 200).select(F.col("id").alias("band"), low.cast("double").alias("low"), (low + width).cast("double").alias("high"))
    return ev.join(bands, "band").filter((F.col("value") >= F.col("low")) & (F.col("value") < F.col("high"))).groupBy("low", "high", "event_type").agg(F.count("*").alias("events"))


_add("range_value_bands", value_bands, "SELECT b.low, b.high, event_type, count(*) AS events FROM events JOIN (SELECT k * 5.0::DOUBLE AS low, (k + 1) * 5.0::DOUBLE AS high FROM range(0, 200) t(k)) b ON value >= b.low AND value < b.high GROUP BY ALL")


def image_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of union, intersection and differences of the two end images of a wedge, by set operations."""
    g = graph(spark, sf_dir, "g1").stored()
    img = cut(S.images_of(g, [Pattern.of(("LARGE", "MEDIUM", "PROMO"), shape("wedge").edges), Pattern.of(("LARGE", "PROMO", "MEDIUM"), shape("wedge").edges)]), "two-images")
    a, b = (img.filter((F.col("pattern_id") == i) & (F.col("u") == 0)).select("v") for i in (0, 1))
    parts = {"both": a.intersect(b), "either": a.union(b).distinct(), "first": a.exceptAll(b), "second": b.exceptAll(a)}
    out = None
    for name, rows in parts.items():
        one = rows.agg(F.count("*").alias("size")).select(F.lit(name).alias("part"), "size")
        out = one if out is None else out.unionByName(one)
    return out


_ENDS = f"WITH {graph_sql('g1')}, c AS (SELECT a.src AS v, b.dst_label AS far, a.dst_label AS mid FROM adj a JOIN adj b ON a.dst = b.src AND a.src <> b.dst WHERE a.src_label = 'LARGE'), x AS (SELECT DISTINCT v FROM c WHERE mid = 'MEDIUM' AND far = 'PROMO'), y AS (SELECT DISTINCT v FROM c WHERE mid = 'PROMO' AND far = 'MEDIUM')"
_add("image_overlap", image_overlap, _ENDS + " SELECT 'both' AS part, count(*) AS size FROM (SELECT v FROM x INTERSECT SELECT v FROM y) UNION ALL SELECT 'either', count(*) FROM (SELECT v FROM x UNION SELECT v FROM y) UNION ALL SELECT 'first', count(*) FROM (SELECT v FROM x EXCEPT SELECT v FROM y) UNION ALL SELECT 'second', count(*) FROM (SELECT v FROM y EXCEPT SELECT v FROM x)")
