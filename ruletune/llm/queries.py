"""The training-data operators as queries over whole tables, and SQL for those that SQL expresses."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import langid, licences, mixing, repetition, sharding, simhash, site_quality, token_counts, toxicity, winnowing


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_simhash_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(_read(spark, sf_dir, "documents"))


def op2_language_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents")
    return langid.identify(docs, langid.train(docs))


def op3_site_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return site_quality.classify(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op4_compression_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _read(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.train(docs, _read(spark, sf_dir, "labels")))


def op5_trie_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(_read(spark, sf_dir, "documents"))


def op6_suffix_repetition(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repetition.judge(_read(spark, sf_dir, "documents"))


def op7_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan(_read(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op8_winnowed_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return winnowing.report(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "benchmark"))


def op9_tiered_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(_read(spark, sf_dir, "documents"))


def op10_licence_digests(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(_read(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    made = [op1_simhash_near_duplicates, op2_language_mixture, op3_site_quality, op4_compression_toxicity, op5_trie_token_counts, op6_suffix_repetition, op7_source_mix, op8_winnowed_decontamination, op9_tiered_shards, op10_licence_digests]
    return {f.__name__: f for f in made}


_OP6 = rf"""
WITH RECURSIVE d AS (
  SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
words AS (SELECT r, generate_subscripts(w, 1) AS i, unnest(w) AS word FROM d),
-- ranks of the runs of 2^level words among those of their document
ranks(level, r, i, k) AS (
  SELECT 0, r, i, dense_rank() OVER (PARTITION BY r ORDER BY word) FROM words
  UNION ALL
  SELECT level + 1, r, i, dense_rank() OVER (PARTITION BY r ORDER BY k, next)
  FROM (
    SELECT level, r, i, k, lead(k, 1 << level) OVER (PARTITION BY r ORDER BY i) AS next, max(k) OVER (PARTITION BY r) < count(*) OVER (PARTITION BY r) AS repeats FROM ranks)
  WHERE next IS NOT NULL AND repeats),
-- windows of 8 and of 4 words are runs of levels 3 and 2
twice AS (SELECT r, 1 << level AS k, i FROM (SELECT r, level, i, count(*) OVER (PARTITION BY r, level, k) AS n FROM ranks WHERE 1 << level IN ({repetition.WINDOW}, {repetition.MIN_REPEAT})) WHERE n > 1),
covered AS (SELECT r, k, count(DISTINCT i + j) AS n FROM twice, range({repetition.WINDOW}) AS x(j) WHERE j < k GROUP BY r, k),
top AS (SELECT r, max(level) AS level FROM (SELECT r, level FROM ranks GROUP BY r, level HAVING count(*) > max(k)) GROUP BY r),
tops AS (SELECT r, level, i, k FROM ranks JOIN top USING (r, level)),
-- a run longer by 2^bit words is two overlapping runs of 2^level words
grown(r, level, bit, n) AS (
  SELECT r, level, level - 1, 1 << level FROM top
  UNION ALL
  SELECT g.r, g.level, g.bit - 1, g.n + CASE WHEN x.r IS NULL THEN 0 ELSE 1 << g.bit END
  FROM grown g LEFT JOIN (
    SELECT DISTINCT r FROM (
      SELECT h.r FROM grown h JOIN tops a ON a.r = h.r JOIN tops b ON b.r = h.r AND b.i = a.i + h.n + (1 << h.bit) - (1 << h.level) WHERE h.bit >= 0
      GROUP BY h.r, a.k, b.k HAVING count(*) > 1)) x ON x.r = g.r
  WHERE g.bit >= 0),
longest AS (SELECT r, max(n) AS n FROM grown GROUP BY r),
lines AS (SELECT r, unnest(string_split(t, chr(10))) AS line FROM d),
dup AS (SELECT r, sum(n - 1) AS n FROM (SELECT r, line, count(*) AS n FROM lines WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY r, line) GROUP BY r),
base AS (
  SELECT d.r, doc_id, len(w)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
    length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(dup.n, 0)::BIGINT AS n_dup_lines, coalesce(c.n, 0)::BIGINT AS n_repeat_words,
    coalesce(m.n, 0)::BIGINT AS n_covered_words, coalesce(longest.n, 0)::BIGINT AS longest_repeat
  FROM d LEFT JOIN dup USING (r) LEFT JOIN longest USING (r)
  LEFT JOIN covered c ON c.r = d.r AND c.k = {repetition.WINDOW} LEFT JOIN covered m ON m.r = d.r AND m.k = {repetition.MIN_REPEAT}),
judged AS (SELECT *, n_words < {repetition.MIN_WORDS} OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM base)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_covered_words, longest_repeat, base_failed,
  NOT base_failed AND n_covered_words <= {repetition.MAX_COVER} * n_words AND longest_repeat <= {repetition.MAX_REPEAT} AS kept
FROM judged
"""

_OP7 = rf"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents),
per AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS place FROM d GROUP BY source),
told AS (SELECT *, CASE place % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM per),
turned AS (SELECT *, row_number() OVER (ORDER BY 2.0 * source_size / weight, place) AS turn FROM told),
levels AS (
  SELECT *, (1.5::DOUBLE * (sum(source_size) OVER ())::DOUBLE - coalesce(2 * sum(source_size) OVER (ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE)
    / (sum(weight) OVER (ORDER BY turn ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level FROM turned),
filled AS (SELECT *, source_size::DOUBLE * 2 / weight <= level AS full_ FROM levels),
targets AS (
  SELECT source, source_size, CASE WHEN full_ THEN source_size::DOUBLE * 2 ELSE weight * (SELECT arg_min(level, turn) FROM filled WHERE NOT full_) END AS target FROM filled),
rated AS (
  SELECT doc_id, size, source_size, target, coalesce(target / nullif(source_size, 0)::DOUBLE, 0) AS rate,
    ('0x' || substr(md5('{mixing.SEED}:' || coalesce(doc_id::VARCHAR, '')), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE AS u
  FROM d JOIN targets ON d.source IS NOT DISTINCT FROM targets.source)
SELECT doc_id, size, source_size, target, (size * (floor(rate)::BIGINT + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END))::BIGINT AS taken FROM rated
"""

_OP8 = rf"""
WITH low AS (
  SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
items AS (
  SELECT row_number() OVER () AS b, item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
windows AS (
  SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS g
  FROM (SELECT item_id, w, least(len(w), {winnowing.SPAN}) AS n, unnest(range(1, len(w) - least(len(w), {winnowing.SPAN}) + 2)) AS i FROM items WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM windows),
places AS (SELECT r, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM low, sizes WHERE len(w) >= n),
found AS (SELECT r, p.n, i, item_id FROM (SELECT r, n, i, array_to_string(w[i:i + n - 1], ' ') AS g FROM places) p JOIN windows USING (n, g)),
words AS (SELECT r, count(DISTINCT i + k) AS n_hit FROM (SELECT DISTINCT r, n, i FROM found) f, range({winnowing.SPAN}) AS x(k) WHERE k < n GROUP BY r),
ids AS (SELECT r, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS listed FROM (SELECT DISTINCT r, item_id::VARCHAR AS s FROM found WHERE item_id IS NOT NULL) GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(listed, '')) AS items_sha256,
  coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM low LEFT JOIN words USING (r) LEFT JOIN ids USING (r)
"""


def oracle_sql() -> dict[str, str]:
    return {"op6_suffix_repetition": _OP6, "op7_source_mix": _OP7, "op8_winnowed_decontamination": _OP8}
