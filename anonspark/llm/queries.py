"""The query of each operator over its whole table, and DuckDB SQL where SQL can express the result."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anonspark.llm import decontamination, language, line_dedup, near_dup, sentence_pieces, token_store, tool_calls, top_k, toxicity, url_filter


def tokenizer_file(name: str) -> str:
    from anonspark import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(spark, _table(spark, sf_dir, "documents"))


def op2_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.language_id(spark, _table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(spark, _table(spark, sf_dir, "pages"))


def op4_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    calls, results = tool_calls.from_turns(_table(spark, sf_dir, "conversations"))
    return tool_calls.link(spark, calls, results, tool_calls.REPLY_SCHEMAS)


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(_table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "n_lines", "n_removed", "text")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(spark, _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op7_sentence_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_pieces, ids, and whether decoding gives the text back."""
    found = sentence_pieces.encode(spark, _table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_file("piece_bpe_32k.model"), round_trip=True)
    return found.select("doc_id", F.size("ids").cast("long").alias("n_pieces"), "ids", F.expr("decoded <=> text").alias("exact"))


def op8_token_tables(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.token_tables(spark, _table(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.json"))


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contamination(spark, _table(spark, sf_dir, "documents").select("doc_id", "text"), _table(spark, sf_dir, "benchmark")).drop("text")


def op10_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k.top_k(spark, _table(spark, sf_dir, "embeddings"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_near_dup, op2_language, op3_url_filter, op4_tool_calls, op5_line_dedup, op6_toxicity, op7_sentence_pieces, op8_token_tables, op9_decontamination, op10_top_k, pipeline)}


_NEAR_DUP = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents
), s AS (
  SELECT doc_id, unnest(CASE WHEN len(ws) >= 5 THEN list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')))
                             WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS g
  FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
both_in AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2
), link AS (
  SELECT a, b FROM both_in JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)
), edge AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (
  SELECT a AS doc_id, a AS seen FROM edge
  UNION
  SELECT r.doc_id, e.b FROM reach r JOIN edge e ON e.a = r.seen
), comp AS (SELECT doc_id, min(seen) AS component_id FROM reach GROUP BY doc_id)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(comp.component_id, d.doc_id) AS component_id,
       d.doc_id = coalesce(comp.component_id, d.doc_id) AS kept
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN comp USING (doc_id)
"""

_LINE_DEDUP = r"""
WITH l AS (SELECT doc_id, str_split(text, chr(10)) AS ls FROM documents),
w AS (
  SELECT doc_id, unnest(range(0, len(ls) - 2)) AS pos, unnest(list_transform(range(1, len(ls) - 1), lambda i: array_to_string(ls[i:i + 2], chr(10)))) AS win
  FROM l WHERE len(ls) >= 3
), r AS (
  SELECT doc_id, pos, row_number() OVER o AS rn, first_value(doc_id) OVER o AS fd, first_value(pos) OVER o AS fa
  FROM w WINDOW o AS (PARTITION BY win ORDER BY doc_id, pos)
), gone AS (
  SELECT DISTINCT doc_id, unnest(range(CASE WHEN doc_id = fd THEN greatest(pos, fa + 3) ELSE pos END, pos + 3)) AS line FROM r WHERE rn > 1
), g AS (SELECT doc_id, list(line) AS lines FROM gone GROUP BY doc_id)
SELECT l.doc_id, len(ls)::BIGINT AS n_lines, coalesce(len(g.lines), 0)::BIGINT AS n_removed,
       array_to_string(CASE WHEN g.lines IS NULL THEN ls ELSE list_transform(list_filter(range(0, len(ls)), lambda i: NOT list_contains(g.lines, i)), lambda i: ls[i + 1]) END, chr(10)) AS text
FROM l LEFT JOIN g USING (doc_id)
"""

_TOP_K = """
WITH v AS (
  SELECT row_number() OVER () AS n, vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS x FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.n, q.vec_id AS query_id, c.vec_id, list_dot_product(q.x, c.x)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.x) = len(c.x) WHERE q.vec_id % 50 = 0
)
SELECT query_id, (row_number() OVER (PARTITION BY n ORDER BY score DESC, vec_id))::INTEGER AS rank, vec_id, score FROM s
QUALIFY rank <= 5
"""

_TOOL_CALLS = """
WITH c AS (SELECT conv_id, turn, turn::VARCHAR AS call_id, text FROM conversations WHERE role = 'user'),
r AS (SELECT conv_id, turn, (turn - 1)::VARCHAR AS call_id, text FROM conversations WHERE role = 'assistant')
SELECT coalesce(c.conv_id, r.conv_id) AS conv_id, CASE WHEN c.turn IS NULL THEN NULL ELSE 0 END::INTEGER AS level, coalesce(c.turn, r.turn) AS turn,
       coalesce(c.call_id, r.call_id) AS call_id, CASE WHEN c.turn IS NULL THEN 'orphan' WHEN r.turn IS NULL THEN 'open' ELSE 'linked' END AS status,
       r.turn AS result_turn, CASE WHEN c.turn IS NULL THEN NULL ELSE true END AS valid, '' AS problems,
       '{"arguments":' || CASE WHEN c.turn IS NULL THEN 'null' ELSE '{"prompt":' || to_json(c.text)::VARCHAR || '}' END || ',"id":' || to_json(coalesce(c.call_id, r.call_id))::VARCHAR
       || ',"name":' || CASE WHEN c.turn IS NULL THEN 'null' ELSE '"reply"' END || ',"result":' || coalesce(to_json(r.text)::VARCHAR, 'null') || '}' AS json
FROM c FULL JOIN r ON c.conv_id = r.conv_id AND c.call_id = r.call_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_near_dup": _NEAR_DUP, "op4_tool_calls": _TOOL_CALLS, "op5_line_dedup": _LINE_DEDUP, "op10_top_k": _TOP_K}
