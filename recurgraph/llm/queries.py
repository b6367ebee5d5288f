"""The registered queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurgraph.runtime import load


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weak supervision over quality rules, every whole text of documents."""
    from recurgraph.llm.quality_rules import quality_verdicts

    got = quality_verdicts(load(spark, sf_dir, "documents", "doc_id", "text"))
    return got.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "quality", "kept")


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Repeated lines over all documents."""
    from recurgraph.llm.line_dedup import line_digests

    return line_digests(load(spark, sf_dir, "documents", "doc_id", "text"))


def op2_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Log10 probability of every text under a model of the training texts."""
    from recurgraph.llm.lm_scoring import score_documents

    return score_documents(load(spark, sf_dir, "documents", "doc_id", "text"))


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into sequences of 4096 tokens."""
    from recurgraph.llm.packing import pack_documents

    return pack_documents(load(spark, sf_dir, "documents", "doc_id", "text"))


def op4_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links and components of all embeddings."""
    from recurgraph.llm.embedding_dedup import embedding_components

    return embedding_components(load(spark, sf_dir, "embeddings", "vec_id", "embedding"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the mix takes of every document."""
    from recurgraph.llm.mixing import mix_counts

    return mix_counts(load(spark, sf_dir, "documents", "doc_id", "source", "text"))


def op6_importance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Importance of every document against the good ones, and the sample drawn."""
    from recurgraph.llm.importance import importance_sample

    return importance_sample(load(spark, sf_dir, "documents", "doc_id", "text"), load(spark, sf_dir, "labels", "doc_id", "quality"))


def op7_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Passages of all documents that a smaller document holds too."""
    from recurgraph.llm.substring import repeated_passages

    return repeated_passages(load(spark, sf_dir, "documents", "doc_id", "text"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of every text."""
    from recurgraph.llm.toxicity import toxicity_scores

    return toxicity_scores(load(spark, sf_dir, "documents", "doc_id", "text"), load(spark, sf_dir, "labels", "doc_id", "toxic"))


def op9_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate components over all documents."""
    from recurgraph.llm.minhash import near_duplicate_components

    return near_duplicate_components(load(spark, sf_dir, "documents", "doc_id", "text"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quality_rules": op1_quality_rules,
        "op2_lm_scoring": op2_lm_scoring,
        "op3_packing": op3_packing,
        "op4_embedding_dedup": op4_embedding_dedup,
        "op5_mixing": op5_mixing,
        "op6_importance": op6_importance,
        "op7_substring": op7_substring,
        "op8_toxicity": op8_toxicity,
        "op9_minhash": op9_minhash,
        "op10_line_dedup": op10_line_dedup,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_embedding_dedup": OP4_SQL, "op9_minhash": OP9_SQL, "op10_line_dedup": OP10_SQL}


OP10_SQL = r"""
WITH lines AS (
  SELECT doc_id, UNNEST(string_split(COALESCE(text, ''), chr(10))) AS line,
         UNNEST(range(len(string_split(COALESCE(text, ''), chr(10))))) AS pos
  FROM documents
), keyed AS (
  SELECT doc_id, line, pos,
         translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM lines
), firsts AS (
  SELECT k, MIN(doc_id) AS first_doc FROM keyed WHERE length(k) >= 10 GROUP BY k
), marked AS (
  SELECT y.doc_id, y.line, y.pos, COALESCE(f.first_doc < y.doc_id, FALSE) AS gone
  FROM keyed y LEFT JOIN firsts f ON y.k = f.k
)
SELECT doc_id, COUNT(*) AS n_lines, CAST(SUM(CASE WHEN gone THEN 1 ELSE 0 END) AS BIGINT) AS n_dropped,
       sha256(COALESCE(string_agg(CASE WHEN NOT gone THEN line END, chr(10) ORDER BY pos), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

#: Components by the smallest id that recursion reaches over ``link(a, b)``, given both ways.
_REACHED = """
reach(id, root) AS (
  SELECT {id}, {id} FROM {table}
  UNION
  SELECT r.id, l.b FROM reach r JOIN link l ON r.root = l.a
), component AS (SELECT id, MIN(root) AS root FROM reach GROUP BY id)"""

OP4_SQL = (
    """
WITH RECURSIVE vectors AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
), valid AS (
  SELECT vec_id, e, sqrt(list_inner_product(e, e)) AS norm FROM vectors
  WHERE len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(e, lambda x: x <> 0)) > 0
), link AS (
  SELECT x.vec_id AS a, y.vec_id AS b FROM valid x JOIN valid y ON x.vec_id <> y.vec_id AND len(x.e) = len(y.e)
  WHERE list_inner_product(x.e, y.e) >= 0.9 * x.norm * y.norm
), """
    + _REACHED.format(id="vec_id", table="embeddings")
    + """, counts AS (SELECT a, COUNT(*) AS n FROM link GROUP BY a)
SELECT vec_id, COALESCE(n, 0) AS n_links, root AS component_id, vec_id = root AS kept
FROM embeddings JOIN component ON vec_id = id LEFT JOIN counts ON vec_id = a
"""
)

OP9_SQL = (
    r"""
WITH RECURSIVE worded AS (
  SELECT doc_id, regexp_extract_all(translate(COALESCE(text, ''),
    'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^ 	-]+') AS w
  FROM documents
), shingle AS MATERIALIZED (
  SELECT DISTINCT doc_id, UNNEST(CASE WHEN len(w) = 0 THEN []
    WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS s
  FROM worded
), sizes AS (
  SELECT doc_id, COUNT(*) AS n FROM shingle GROUP BY doc_id
), met AS (
  SELECT x.doc_id AS a, y.doc_id AS b, COUNT(*) AS c
  FROM shingle x JOIN shingle y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY 1, 2
), link AS MATERIALIZED (
  SELECT a, b FROM met JOIN sizes x ON a = x.doc_id JOIN sizes y ON b = y.doc_id
  WHERE 100 * c >= 75 * (x.n + y.n - c)
), """
    + _REACHED.format(id="doc_id", table="documents")
    + """
SELECT d.doc_id, COALESCE(n, 0) AS n_shingles, root AS component_id, d.doc_id = root AS kept
FROM documents d JOIN component ON d.doc_id = id LEFT JOIN sizes s ON s.doc_id = d.doc_id
"""
)
