"""The registered queries over the training-data tables, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op4_minhash_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import neardup

    return neardup.components(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour import _tokenizer_assets

    from detour.llm import packing

    return packing.pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import mixing

    return mixing.taken(_table(spark, sf_dir, "documents"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import toxicity

    return toxicity.classify(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


OP5_SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
    coalesce(doc_id::VARCHAR, md5(coalesce(text, ''))) AS salt_key FROM documents),
k AS (SELECT greatest(1, least(64, (count(*) + 2047) // 2048), (count(*) + 999999) // 1000000) AS salts FROM d),
c AS (
  SELECT d.*, CASE WHEN size > 0 THEN -(4 * length(bin(size)) + ((size * 4) >> (length(bin(size)) - 1))) ELSE 0 END AS class,
         ('0x' || substr(md5(salt_key), 1, 7))::BIGINT % salts AS salt FROM d, k),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size, (row_number() OVER (ORDER BY source NULLS LAST) - 1)::BIGINT AS rk
  FROM c GROUP BY source),
w AS (SELECT *, CASE rk % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END::DOUBLE AS weight FROM s),
x AS (
  SELECT *, row_number() OVER (ORDER BY source_size / weight, rk) AS place, sum(source_size) OVER () AS all_size, sum(weight) OVER () AS all_weight,
    coalesce(sum(source_size) OVER (ORDER BY source_size / weight, rk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS capped_size,
    coalesce(sum(weight) OVER (ORDER BY source_size / weight, rk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS capped_weight FROM w),
l AS (SELECT *, (all_size::DOUBLE * 1.5::DOUBLE - capped_size::DOUBLE * 2::DOUBLE) / (all_weight - capped_weight) AS level FROM x),
f AS (SELECT arg_min(level, place) AS level FROM l WHERE level * weight <= source_size::DOUBLE * 2::DOUBLE),
t AS (
  SELECT l.source, l.source_size, least(l.source_size::DOUBLE * 2::DOUBLE, coalesce(f.level * l.weight, l.source_size::DOUBLE * 2::DOUBLE)) AS target
  FROM l LEFT JOIN f ON true),
r AS (
  SELECT c.*, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN t.target / t.source_size::DOUBLE ELSE 0::DOUBLE END AS rate,
    ('0x' || substr(md5(coalesce('17:' || c.source, '17')), 1, 7))::BIGINT / 268435456::DOUBLE AS start,
    row_number() OVER (PARTITION BY c.source ORDER BY class, salt, size DESC, doc_id) AS nth
  FROM c JOIN t ON c.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
  (least(2, floor(nth * rate + start) - floor((nth - 1) * rate + start)) * size)::BIGINT AS taken FROM r
"""


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import language

    return language.classify(_table(spark, sf_dir, "documents"))


def op10_lattice_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import lattice

    return lattice.links(_table(spark, sf_dir, "embeddings"))


def op3_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import chat

    return chat.render(_table(spark, sf_dir, "conversations"))


def op6_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import media

    return media.digest(_table(spark, sf_dir, "documents"))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import pii

    return pii.replace(_table(spark, sf_dir, "documents").select("doc_id", "text"), pii.session_key(spark))


def op8_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    from detour.llm import licences

    return licences.scan(_table(spark, sf_dir, "documents"))


OP3_SQL = """
WITH t AS (SELECT DISTINCT conv_id, turn, role, text FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL),
l AS (SELECT conv_id, list({'turn': turn, 'role': role, 'text': text} ORDER BY turn, role NULLS FIRST, text NULLS FIRST) AS ts, max(turn) AS last FROM t GROUP BY conv_id),
gone AS (SELECT DISTINCT a.conv_id FROM l a JOIN l b ON a.conv_id <> b.conv_id AND a.ts[1] = b.ts[1] AND (
    (len(b.ts) > len(a.ts) AND b.ts[1:len(a.ts)] = a.ts AND b.ts[len(a.ts) + 1].turn > a.last) OR (a.ts = b.ts AND b.conv_id < a.conv_id))),
s AS (SELECT t.*, '<|im_start|>' || replace(replace(coalesce(role, 'user'), '<|', '< |'), '|>', '| >') || chr(10)
    || replace(replace(coalesce(text, ''), '<|', '< |'), '|>', '| >') || '<|im_end|>' || chr(10) AS line, floor(turn / 512)::BIGINT AS part,
    (row_number() OVER (PARTITION BY conv_id, floor(turn / 512) ORDER BY turn, role NULLS FIRST, text NULLS FIRST) - 1) // 512 AS piece
  FROM t WHERE conv_id NOT IN (SELECT conv_id FROM gone))
SELECT conv_id, part, piece::BIGINT AS piece, count(*)::BIGINT AS n_turns,
  string_agg(line, '' ORDER BY turn, role NULLS FIRST, text NULLS FIRST) AS rendered FROM s GROUP BY ALL
"""


def queries() -> dict:
    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {"op3_chat": OP3_SQL, "op5_mixing": OP5_SQL}
