"""The queries of this subpackage and their SQL, for ``__spark_entry__.py``."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import language_id, line_quality, lm_score, media, mixing, near_dup, packing, sstable, tool_calls, toxicity
from .common import documents

#: A-Z to a-z and nothing else; the words of a text.
_LOW = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_log_bilinear(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.held_out_score(documents(spark, sf_dir), modulus=7, held=2)


def op2_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tool_calls.link(tool_calls.from_conversations(table(spark, sf_dir, "conversations")))


OP2_SQL = """
WITH RECURSIVE m AS (
  SELECT conv_id, turn, role, text,
    CASE role WHEN 'user' THEN 'call' WHEN 'assistant' THEN 'result' ELSE 'message' END AS kind,
    CASE role WHEN 'user' THEN turn WHEN 'assistant' THEN turn - 1 END AS cid FROM conversations),
c AS (SELECT DISTINCT conv_id, cid FROM m WHERE kind = 'call'),
r AS (SELECT DISTINCT conv_id, cid FROM m WHERE kind = 'result'),
u AS (
  SELECT conv_id, cid, 0 AS level FROM c WHERE NOT EXISTS (SELECT 1 FROM c d WHERE d.conv_id = c.conv_id AND d.cid = c.cid - 2)
  UNION ALL SELECT c.conv_id, c.cid, u.level + 1 FROM u JOIN c ON c.conv_id = u.conv_id AND c.cid = u.cid + 2)
SELECT m.conv_id, m.turn, m.kind, 'c' || m.cid AS call_id,
  CASE WHEN kind = 'message' THEN 'none' WHEN kind = 'call' AND r.cid IS NULL THEN 'missing_result'
    WHEN kind = 'result' AND u.cid IS NULL THEN 'orphan_result' ELSE 'linked' END AS link,
  CASE WHEN kind = 'message' OR u.cid IS NULL THEN 0 ELSE 2 * u.level + (kind = 'result')::INT END::BIGINT AS depth,
  CASE WHEN kind = 'call' THEN text IS NOT NULL END AS valid,
  CASE WHEN kind = 'call' THEN CASE WHEN text IS NULL THEN 'missing:prompt' ELSE '' END END AS errors,
  CASE kind
    WHEN 'call' THEN '{"arguments":{"prompt":' || to_json(text) || ',"turn":' || turn || '},"call_id":"c' || m.cid || '","kind":"call","role":"user","tool":"answer","turn":' || turn || '}'
    WHEN 'result' THEN '{"call_id":"c' || m.cid || '","content":' || to_json(text) || ',"kind":"result","role":"assistant","turn":' || turn || '}'
    ELSE '{"content":' || to_json(text) || ',"kind":"message","role":' || to_json(role) || ',"turn":' || turn || '}' END AS canonical
FROM m LEFT JOIN u ON u.conv_id = m.conv_id AND u.cid = m.cid LEFT JOIN r ON r.conv_id = m.conv_id AND r.cid = m.cid
"""


def op3_toxicity_cnn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.held_out_score(documents(spark, sf_dir), table(spark, sf_dir, "labels"), modulus=5, held=0)


def op4_media_archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.round_trip(documents(spark, sf_dir)).drop("error")


def op5_line_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_quality.mark(documents(spark, sf_dir), table(spark, sf_dir, "labels"))


def op6_harmonic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir))


def op8_entropy_balancing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


def op9_sstable(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sstable.round_trip(documents(spark, sf_dir))


def op10_string_kernel(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.held_out_identify(documents(spark, sf_dir), modulus=4, held=2)


def op7_superminhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(documents(spark, sf_dir), width=4, percent=80)


OP7_SQL = f"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS.format(_LOW)} AS ws FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 4 THEN [array_to_string(ws, ' ')]
    ELSE list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i + 3], ' ')) END) AS sh FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
l AS (
  SELECT x.doc_id AS a, y.doc_id AS b FROM s x JOIN s y ON x.sh = y.sh AND x.doc_id <> y.doc_id
  JOIN n nx ON nx.doc_id = x.doc_id JOIN n ny ON ny.doc_id = y.doc_id
  GROUP BY x.doc_id, y.doc_id, nx.n, ny.n HAVING 100 * count(*) >= 80 * (nx.n + ny.n - count(*))),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.m AS component_id, d.doc_id = c.m AS kept
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT a AS doc_id, min(b) AS m FROM r GROUP BY a) c USING (doc_id)
"""

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_log_bilinear": op1_log_bilinear,
    "op2_tool_calls": op2_tool_calls,
    "op3_toxicity_cnn": op3_toxicity_cnn,
    "op4_media_archive": op4_media_archive,
    "op5_line_crf": op5_line_crf,
    "op6_harmonic_packing": op6_harmonic_packing,
    "op7_superminhash": op7_superminhash,
    "op8_entropy_balancing": op8_entropy_balancing,
    "op9_sstable": op9_sstable,
    "op10_string_kernel": op10_string_kernel,
}
ORACLES: dict[str, str] = {
    "op2_tool_calls": OP2_SQL,
    "op7_superminhash": OP7_SQL,
}
