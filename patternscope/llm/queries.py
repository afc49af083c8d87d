"""The ten operator queries over the given tables, with the SQL of those that SQL can express.

Vocabulary files stay where they are installed; ``TOKENIZERS`` maps a vocabulary to its path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import balltree, bitpack, editprint, language, mixing, neardup, packing, secrets, toxicity, webtext
from ._common import table


def vocabulary(name: str) -> str:
    from patternscope import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity_report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return webtext.extract_pages(table(spark, sf_dir, "pages"))


def op3_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bitpack.token_table(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"), "byte", end_id=2)


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"), "word", end_id=0, capacity=2048)


def op5_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.secret_report(table(spark, sf_dir, "documents"))


def op7_edit_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return editprint.neighbour_fingerprints(table(spark, sf_dir, "documents"))


def op7_edit_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return editprint.edit_near_duplicates(table(spark, sf_dir, "documents"), percent=2)


def op8_inner_product_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return balltree.top_inner_products(table(spark, sf_dir, "embeddings"))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.language_report(table(spark, sf_dir, "documents"))


def op10_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), words=4, percent=80)


def queries() -> dict:
    return {f.__name__: f for f in (op1_toxicity, op2_html_text, op3_token_shards, op4_best_fit_packing, op5_source_mix, op6_secret_scan, op7_edit_fingerprints, op7_edit_near_duplicates, op8_inner_product_topk, op9_language_id, op10_near_duplicates)}


def _secret_sql() -> str:
    """Spans from the text between matches and the matches, kind by kind."""
    kinds = []
    for turn, r in enumerate(secrets.RULES):
        p = r.pattern.replace("'", "''")
        part = f"length(regexp_extract_all(t, '{p}', {r.group})[i]) >= {r.least}"
        start = f"coalesce(list_sum(list_transform(regexp_split_to_array(t, '{p}')[1:i], lambda x: length(x))), 0) + coalesce(list_sum(list_transform(regexp_extract_all(t, '{p}')[1:i-1], lambda x: length(x))), 0)"
        kinds.append(
            f"list_transform(list_filter(range(1, len(regexp_extract_all(t, '{p}')) + 1), lambda i: {part}), "
            f"lambda i: {{'s': ({start})::BIGINT, 'o': {turn}, 'e': ({start} + length(regexp_extract_all(t, '{p}')[i]))::BIGINT, 'k': '{r.kind}'}})"
        )
    text = "coalesce(array_to_string(list_transform({}, lambda x: x.k || ':' || x.s || ':' || x.e), ','), '')"
    base = text.format("list_filter(list_sort(list_concat(" + ", ".join(f"l{i}" for i in range(len(kinds))) + ")), lambda x: x.o < 3)")
    every = text.format("list_sort(list_concat(" + ", ".join(f"l{i}" for i in range(len(kinds))) + "))")
    return (
        "SELECT doc_id, len(l0)::BIGINT AS n_assign, len(l1)::BIGINT AS n_access, len(l2)::BIGINT AS n_hex, "
        f"sha256({base}) AS base_sha256, {every} AS spans FROM (SELECT doc_id, "
        + ", ".join(f"{k} AS l{i}" for i, k in enumerate(kinds))
        + " FROM (SELECT doc_id, coalesce(text, '') AS t FROM documents))"
    )


NEAR_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i+3], ' '))) END AS s FROM words
), shingle AS (SELECT doc_id, len(s) AS n, hash(unnest(s)) AS h FROM sets
), pairs AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM shingle a JOIN shingle b ON a.h = b.h AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))
), edges AS (SELECT x, y FROM pairs UNION SELECT y, x FROM pairs
), reach(node, root) AS (SELECT doc_id, doc_id FROM sets UNION SELECT e.y, r.root FROM reach r JOIN edges e ON e.x = r.node)
SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, r.root AS component_id, s.doc_id = r.root AS kept
FROM sets s JOIN (SELECT node, min(root) AS root FROM reach GROUP BY node) r ON r.node = s.doc_id
"""

INNER_SQL = """
WITH clean AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), scored AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(range(1, len(q.v) + 1), lambda i: q.v[i] * c.v[i]))::BIGINT AS score
  FROM clean q JOIN clean c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v)
), ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM scored)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 5
"""


def oracle_sql() -> dict[str, str]:
    return {"op6_secret_scan": _secret_sql(), "op8_inner_product_topk": INNER_SQL, "op10_near_duplicates": NEAR_SQL}
