"""The corpus queries: each applies its operator to the whole of its table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def piece_model_path() -> str:
    from boundsketch import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op1_prefix_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chat import expand, read_back

    odd = F.lit(r"\### Assistant: </turn> ok")
    added = spark.range(1).select(F.inline(F.array(*(F.struct(F.lit(-7).cast("long").alias("conv_id"), F.lit(k).cast("long").alias("turn"), F.lit(r).alias("role"), odd.alias("text")) for k, r in enumerate(("user", "assistant"))))))
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(added)
    return read_back(expand(turns))


def op2_randomness(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secret_scan import scan_secrets

    return scan_secrets(table(spark, sf_dir, "documents")).drop("found")


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc import archive_folder, read_archives, write_archives

    folder = archive_folder(spark)
    manifest = write_archives(table(spark, sf_dir, "pages"), folder, revisit_bytes=1000)
    return read_archives(manifest, folder, keep_payload=False).drop("target_uri")


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .pii import scan_pii

    return scan_pii(table(spark, sf_dir, "documents")).drop("found")


def op5_decision_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality_rules import fit, judge

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    judged = judge(docs, fit(docs, table(spark, sf_dir, "labels")))
    counts = [F.col(f"__s.{n}").alias(n) for n in ("n_words", "word_chars", "n_symbols")]
    return judged.select("doc_id", *counts, F.col("__s.line.dup").alias("n_dup_lines"), F.col("__s.n_repeat_words").alias("n_repeat_words"), F.col("__base_failed").alias("base_failed"), F.col("__kept").alias("kept"), F.col("__rule").alias("rule"))


def op6_rendezvous(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import assign_shards, number_slots

    rows = assign_shards(table(spark, sf_dir, "documents"), weights=(1.0,) * 8)
    return number_slots(rows).select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op7_circulant_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .near_dedup import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), shingle=3, threshold=0.85).drop("class_id")


#: The rules that the query applies.
URL_RULES = ("allow org/", "block example.org/es/", "block example.org/en/1", "allow com/fr/", "block com/de/")


def op8_boosted_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .url_filter import judge_urls, parse_rules, train

    pages, rules = table(spark, sf_dir, "pages").select("page_id", "url"), parse_rules(URL_RULES)
    return judge_urls(pages, rules, train(pages, rules)).withColumn("score", F.round("score", 6))


def op9_wu_manber(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import scan_overlap

    return scan_overlap(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), window=13).drop("item_ids")


def op10_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .piece_codec import encode_decode

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return encode_decode(docs, piece_model_path(), keep_ids=False, dropped=("text",))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_prefix_target": op1_prefix_target,
    "op2_randomness": op2_randomness,
    "op3_warc": op3_warc,
    "op5_decision_list": op5_decision_list,
    "op4_pii": op4_pii,
    "op6_rendezvous": op6_rendezvous,
    "op7_circulant_minhash": op7_circulant_minhash,
    "op8_boosted_urls": op8_boosted_urls,
    "op9_wu_manber": op9_wu_manber,
    "op10_piece_codec": op10_piece_codec,
}

#: Word lists, windows and their occurrences for DuckDB.
ORACLES: dict[str, str] = {
    "op1_prefix_target": r"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
sized AS (
  SELECT *, row_number() OVER w AS k, count(*) OVER (PARTITION BY conv_id) AS n,
    length('<turn >') + length('</turn>' || chr(10)) + length(replace(replace(replace(replace(role, '\', '\\'), '<turn', '<\turn'), '</turn', '<\/turn'), '>', '<\g'))
    + length(replace(replace(replace(text, '\', '\\'), '<turn', '<\turn'), '</turn', '<\/turn')) AS size
  FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text)),
upto AS (SELECT *, sum(size) OVER (PARTITION BY conv_id ORDER BY k) AS chars FROM sized)
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY k)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY k) FILTER (role = 'assistant'), '')) AS loss_sha256,
  coalesce(sum(chars) FILTER (role = 'assistant' OR k = n), 0)::BIGINT AS formatted_chars,
  count(*) FILTER (role = 'assistant' OR k = n)::BIGINT AS n_examples
FROM upto GROUP BY conv_id
""",
    "op3_warc": r"""
WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
f AS (SELECT html, max(page_id) AS first FROM p WHERE strlen(html) >= 1000 GROUP BY html HAVING count(*) > 1)
SELECT page_id, strlen(html)::BIGINT AS payload_bytes, sha1(html) AS payload_digest,
  CASE WHEN first IS NULL OR page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> first THEN first END AS refers_to
FROM p LEFT JOIN f USING (html)
""",
    "op9_wu_manber": r"""
WITH folded AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
items AS MATERIALIZED (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
patterns AS MATERIALIZED (
  SELECT DISTINCT item_id, least(13, len(w)) AS n, array_to_string(w[i:i + least(13, len(w)) - 1], ' ') AS p
  FROM (SELECT item_id, w, unnest(generate_series(1, greatest(len(w) - 12, 1))) AS i FROM items WHERE len(w) > 0)),
found AS MATERIALIZED (
  SELECT d.doc_id, d.i, q.n, q.item_id
  FROM (SELECT doc_id, w, n, unnest(generate_series(1, len(w) - n + 1)) AS i FROM folded, (SELECT DISTINCT n FROM patterns) WHERE len(w) >= n) d
  JOIN patterns q ON q.n = d.n AND q.p = array_to_string(d.w[d.i:d.i + d.n - 1], ' ')),
hits AS (SELECT doc_id, count(DISTINCT k) AS h FROM (SELECT doc_id, unnest(generate_series(i, i + n - 1)) AS k FROM found) GROUP BY doc_id),
ids AS (SELECT doc_id, count(*) AS c, string_agg(s, ',' ORDER BY s) AS l FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS s FROM found) GROUP BY doc_id)
SELECT f.doc_id, len(f.w)::BIGINT AS n_words, coalesce(h.h, 0)::BIGINT AS n_hit, coalesce(i.c, 0)::BIGINT AS n_items,
  sha256(coalesce(i.l, '')) AS items_sha256, coalesce(h.h, 0) > 0 AND 20 * coalesce(h.h, 0) >= len(f.w) AS contaminated
FROM folded f LEFT JOIN hits h USING (doc_id) LEFT JOIN ids i USING (doc_id)
""",
}
