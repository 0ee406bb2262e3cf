"""The queries of the operators, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import byte_bpe, chat, classifier, minhash, mixing, nn_descent, quality_rules, sharding, suffix_dedup, url_reputation
from .common import Scratch, table


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return suffix_dedup.digest(docs, suffix_dedup.repeats(docs, Scratch(spark, "op1")))


def op2_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = " ".join(["</s>[INST]", "ok", "[/INST]"])
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame([(-1, 0, "user", own), (-1, 1, "assistant", own)], "conv_id long, turn long, role string, text string")
    back = chat.read_back(chat.examples(rows.unionByName(extra)))
    lines = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = F.array_join("losses", "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(lines, 256).alias("turns_sha256"),
        F.char_length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.col("formatted_chars").cast("long").alias("formatted_chars"),
    )


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tdroute import _tokenizer_assets

    return byte_bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality_rules.assess(table(spark, sf_dir, "documents"), Scratch(spark, "op4"), ["doc_id"])
    return judged.select("doc_id", *quality_rules.MEASURES, "base_failed", "kept")


def op5_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(spark, sf_dir, "documents"), Scratch(spark, "op5"), words=4, percent=80)


def op6_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classifier.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(table(spark, sf_dir, "documents"), Scratch(spark, "op7"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def op8_url_reputation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_reputation.judge(table(spark, sf_dir, "pages"), table(spark, sf_dir, "labels"), Scratch(spark, "op8"))


def op9_nn_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nn_descent.near_duplicates(table(spark, sf_dir, "embeddings"), Scratch(spark, "op9"), threshold=0.93)


def op10_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"), Scratch(spark, "op10"))


QUERIES = {
    "op1_suffix_dedup": op1_suffix_dedup,
    "op2_chat": op2_chat,
    "op3_byte_bpe": op3_byte_bpe,
    "op4_quality_rules": op4_quality_rules,
    "op5_minhash": op5_minhash,
    "op6_classifier": op6_classifier,
    "op7_mixing": op7_mixing,
    "op8_url_reputation": op8_url_reputation,
    "op9_nn_descent": op9_nn_descent,
    "op10_sharding": op10_sharding,
}

ORACLE_SQL = {
    "op2_chat": r"""
WITH rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
sized AS (
  SELECT *, 22 + sum(length(x)) OVER w - length(x) + length(x) AS upto FROM (
    SELECT *, regexp_replace(role, c, '\1\\\2\3', 'g') || regexp_replace(text, c, '\1\\\2\3', 'g') AS x
    FROM rows, (SELECT '([<\[])(\\*)(\|turn\|>|\|text\|>|\|end\|>|s>|/s>|INST\]|/INST\])' AS c))
  WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text ROWS UNBOUNDED PRECEDING)),
numbered AS (
  SELECT *, row_number() OVER w AS k, count(*) OVER (PARTITION BY conv_id) AS n,
    (sum(length(x) + 23) OVER w)::BIGINT AS chars
  FROM sized WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text ROWS UNBOUNDED PRECEDING))
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY k)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY k) FILTER (role = 'assistant'), '')) AS loss_sha256,
  (coalesce(sum(chars) FILTER (role = 'assistant'), 0) + coalesce(max(chars) FILTER (k = n AND role <> 'assistant'), 0))::BIGINT AS formatted_chars
FROM numbered GROUP BY conv_id""",
    "op4_quality_rules": r"""
WITH base AS (
  SELECT doc_id, lang, source, coalesce(text, '') AS text,
    regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS l FROM documents),
windows AS (
  SELECT doc_id, i, array_to_string(w[i:i + 4], chr(10)) AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM base)),
repeated AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM windows) WHERE c > 1),
covered AS (
  SELECT doc_id, sum(least(5, coalesce(nxt - i, 5)))::BIGINT AS n FROM (
    SELECT doc_id, i, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS nxt FROM repeated) GROUP BY doc_id),
m AS (
  SELECT doc_id, lang, source, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
    (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
    (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(covered.n, 0)::BIGINT AS n_repeat_words, len(l) AS lines
  FROM base LEFT JOIN covered USING (doc_id)),
b AS (
  SELECT *, 1000 * n_symbols // greatest(word_chars, 1) AS m_symbols, 1000 * n_dup_lines // greatest(lines, 1) AS m_dup_lines,
    10 * word_chars // greatest(n_words, 1) AS m_word_len, (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed FROM m),
raw AS (SELECT lang, source, unnest([{'m': 's', 'v': m_symbols}, {'m': 'd', 'v': m_dup_lines}, {'m': 'w', 'v': m_word_len}]) AS p FROM b WHERE NOT base_failed),
vals AS (SELECT lang, source, {'m': p.m, 'v': (p.v >> greatest(0, length(bin(p.v)) - 6)) << greatest(0, length(bin(p.v)) - 6)} AS p FROM raw),
lifted AS (
  SELECT 0 AS level, lang, source, p.m AS m, p.v AS v FROM vals UNION ALL SELECT 1, lang, NULL, p.m, p.v FROM vals
  UNION ALL SELECT 2, NULL, NULL, p.m, p.v FROM vals),
q AS (
  SELECT level, lang, source, m, count(*) AS total, quantile_disc(v, 0.25) AS q1, quantile_disc(v, 0.75) AS q3 FROM lifted GROUP BY ALL),
f AS (
  SELECT level, lang, source, max(total) AS total, max(4 * q3 - 3 * q1 + 50) FILTER (m = 's') AS hs, max(4 * q3 - 3 * q1 + 300) FILTER (m = 'd') AS hd,
    max(4 * q3 - 3 * q1 + 30) FILTER (m = 'w') AS hw, max(4 * q1 - 3 * q3 - 30) FILTER (m = 'w') AS lw FROM q GROUP BY ALL),
j AS (
  SELECT b.*, CASE WHEN f0.total >= 50 THEN 0 WHEN f1.total >= 50 THEN 1 ELSE 2 END AS k, f0.hs AS hs0, f0.hd AS hd0, f0.hw AS hw0, f0.lw AS lw0,
    f1.hs AS hs1, f1.hd AS hd1, f1.hw AS hw1, f1.lw AS lw1, f2.hs AS hs2, f2.hd AS hd2, f2.hw AS hw2, f2.lw AS lw2
  FROM b LEFT JOIN f f0 ON f0.level = 0 AND f0.lang IS NOT DISTINCT FROM b.lang AND f0.source IS NOT DISTINCT FROM b.source
  LEFT JOIN f f1 ON f1.level = 1 AND f1.lang IS NOT DISTINCT FROM b.lang LEFT JOIN f f2 ON f2.level = 2)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND coalesce(CASE k
    WHEN 0 THEN m_symbols <= hs0 AND m_dup_lines <= hd0 AND m_word_len <= hw0 AND m_word_len >= lw0
    WHEN 1 THEN m_symbols <= hs1 AND m_dup_lines <= hd1 AND m_word_len <= hw1 AND m_word_len >= lw1
    ELSE m_symbols <= hs2 AND m_dup_lines <= hd2 AND m_word_len <= hw2 AND m_word_len >= lw2 END, true) AS kept
FROM j""",
    "op7_mixing": r"""
WITH rows AS (
  SELECT doc_id, CASE WHEN source IS NULL THEN '1' ELSE '0' || source END AS src, coalesce(text, '') AS t,
    len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents),
keyed AS (
  SELECT doc_id, src, size, t,
    -ln((('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 13))::BIGINT + 0.5::DOUBLE) / 4503599627370496::DOUBLE)
      / ((1000 - least(900, 10000 * (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g'))) // greatest(length(t), 1))) / 1000::DOUBLE) AS key
  FROM rows),
s AS (
  SELECT src, sum(size)::BIGINT AS source_size, [5, 2, 1][1 + (row_number() OVER (ORDER BY src) - 1) % 3] AS weight FROM keyed GROUP BY src),
v AS (
  SELECT *, 2 * source_size AS cap, sum(source_size) OVER ()::DOUBLE * 1.5::DOUBLE AS budget, sum(weight) OVER () AS all_weight,
    coalesce(sum(2 * source_size) OVER w, 0) AS full_before, coalesce(sum(weight) OVER w, 0) AS weight_before
  FROM s WINDOW w AS (ORDER BY 2 * source_size / weight::DOUBLE, src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
lv AS (SELECT *, max((budget - full_before::DOUBLE) / (all_weight - weight_before)::DOUBLE) OVER () AS level FROM v),
tg AS (SELECT src, source_size, least(cap::DOUBLE, weight::DOUBLE * level) AS target FROM lv),
e AS (SELECT *, CASE WHEN source_size = 0 THEN 0 ELSE floor(target / source_size::DOUBLE)::BIGINT END AS epochs FROM tg),
o AS (
  SELECT doc_id, size, source_size, target, epochs, target - (epochs * source_size)::DOUBLE AS rest,
    sum(size) OVER (PARTITION BY src ORDER BY key, size ROWS UNBOUNDED PRECEDING) AS upto FROM keyed JOIN e USING (src))
SELECT doc_id, size, source_size, target, (epochs * size + CASE WHEN upto - size / 2::DOUBLE <= rest THEN size ELSE 0 END)::BIGINT AS taken FROM o""",
    "op8_url_reputation": r"""
WITH p AS (
  SELECT page_id, translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(coalesce(url, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS path FROM pages),
d AS (SELECT *, array_to_string(list_slice(string_split(host, '.'), -2, -1), '.') AS domain, string_split(host, '.')[-1] AS suffix FROM p),
known AS (SELECT doc_id, min(quality) AS good FROM labels WHERE quality IS NOT NULL GROUP BY doc_id),
o AS (
  SELECT host, count(*) AS n, sum(good) AS good FROM d JOIN known ON known.doc_id = try_cast(regexp_extract(path, '/(\d+)[^/]*/?$', 1) AS BIGINT) GROUP BY host),
b AS (SELECT host, domain, suffix, coalesce(n, 0)::DOUBLE AS n, coalesce(good, 0)::DOUBLE AS good FROM (SELECT DISTINCT host, domain, suffix FROM d) LEFT JOIN o USING (host)),
l1 AS (SELECT suffix, sum(n) AS n, sum(good) AS good, (SELECT (sum(good) + 1) / (sum(n) + 2) FROM b) AS m FROM b GROUP BY suffix),
q1 AS (SELECT sum(n) AS t, count(*) AS g, sum(m * (1 - m) * n) AS wi, sum((good / n - m) * (good / n - m) * n) AS bt FROM l1 WHERE n > 0),
k1 AS (SELECT CASE WHEN r > 0 THEN least(1000, greatest(1, 1 / r - 1)) ELSE 1000 END AS k FROM (SELECT (bt - wi * g / t) / nullif(wi * (1 - g / t), 0) AS r FROM q1)),
l2 AS (SELECT b.suffix, b.domain, sum(b.n) AS n, sum(b.good) AS good, any_value((l1.good + k * l1.m) / (l1.n + k)) AS m FROM b JOIN l1 USING (suffix), k1 GROUP BY b.suffix, b.domain),
q2 AS (SELECT sum(n) AS t, count(*) AS g, sum(m * (1 - m) * n) AS wi, sum((good / n - m) * (good / n - m) * n) AS bt FROM l2 WHERE n > 0),
k2 AS (SELECT CASE WHEN r > 0 THEN least(1000, greatest(1, 1 / r - 1)) ELSE 1000 END AS k FROM (SELECT (bt - wi * g / t) / nullif(wi * (1 - g / t), 0) AS r FROM q2)),
l3 AS (SELECT b.host, b.n, b.good, (l2.good + k * l2.m) / (l2.n + k) AS m FROM b JOIN l2 USING (suffix, domain), k2),
q3 AS (SELECT sum(n) AS t, count(*) AS g, sum(m * (1 - m) * n) AS wi, sum((good / n - m) * (good / n - m) * n) AS bt FROM l3 WHERE n > 0),
k3 AS (SELECT CASE WHEN r > 0 THEN least(1000, greatest(1, 1 / r - 1)) ELSE 1000 END AS k FROM (SELECT (bt - wi * g / t) / nullif(wi * (1 - g / t), 0) AS r FROM q3)),
f AS (
  SELECT host, CASE WHEN x / (x + y) + 1.645 * sqrt(x * y / ((x + y) * (x + y) * (x + y + 1))) < 0.5 THEN 'block' ELSE 'allow' END AS method
  FROM (SELECT host, good + k * m AS x, n - good + k * (1 - m) AS y FROM l3, k3)),
r AS (
  SELECT *, CASE
    WHEN (host = 'www.example.com' OR host LIKE '%.www.example.com') AND path LIKE '/en/%' THEN 'www.example.com/en/'
    WHEN (host = 'example.com' OR host LIKE '%.example.com') AND path LIKE '/en/%' THEN 'example.com/en/'
    WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/es/%' THEN 'net/es/'
    WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/fr/%' THEN 'net/fr/'
    WHEN (host = 'com' OR host LIKE '%.com') AND path LIKE '/%' THEN 'com/' END AS rule FROM d)
SELECT page_id, host, path, rule, CASE WHEN rule IN ('com/', 'www.example.com/en/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block' ELSE method END AS verdict
FROM r JOIN f USING (host)""",
}
