"""The registered queries of the text operators and their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontam, hostrules, langid, neardup, notices, repeats, rulefit, subword, toxicity

#: op5 also reports repeated passages of more than fifty words; what it removes is a matter of bytes alone.
PASSAGE_WORDS = 51


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_sentencepiece(spark: SparkSession, sf_dir: str, model: str | None = None) -> DataFrame:
    if model is None:
        from terratrace import _tokenizer_assets

        model = _tokenizer_assets.path("piece_bpe_32k.model")
    out = subword.encode_documents(table(spark, sf_dir, "documents"), model, ["doc_id"])
    return out.select("doc_id", "n_tokens", F.sha2(F.col("ids_text").cast("binary"), 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rulefit.score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"))


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = notices.scan_licences(table(spark, sf_dir, "documents"), ["doc_id"])
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base_labels", ",").alias("base_labels"), F.array_join("labels", ",").alias("labels"), "score")


def op9_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    hard = "</s>[INST] ok [/INST]"
    added = spark.createDataFrame([(-7, 0, "user", hard), (-7, 1, "assistant", hard)], rows.schema)
    out = chat.format_conversations(rows.unionByName(added))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = chat.masked_text(F.col("formatted"), F.col("loss_spans"), F.col("escaped"))
    return out.select(
        "conv_id",
        F.size("turns").cast("bigint").alias("n_turns"),
        F.sha2(said.cast("binary"), 256).alias("turns_sha256"),
        F.length(loss).cast("bigint").alias("loss_chars"),
        F.sha2(loss.cast("binary"), 256).alias("loss_sha256"),
        F.length("formatted").cast("bigint").alias("formatted_chars"),
    )


def op5_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = repeats.remove_repeats(table(spark, sf_dir, "documents"), passage_words=PASSAGE_WORDS)
    return out.select(
        "doc_id",
        "n_bytes",
        "n_removed",
        F.size("spans").cast("bigint").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
        F.col("kept_text").alias("text"),
        F.size("passages").cast("bigint").alias("n_passages"),
        F.aggregate("passages", F.lit(0).cast("bigint"), lambda n, p: n + p["end"] - p["begin"]).alias("n_passage_bytes"),
    )


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")
    )


def op8_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = hostrules.filter_by_host(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def queries() -> dict:
    return {f.__name__: f for f in (op1_sentencepiece, op2_quality, op3_near_duplicates, op4_license_scan, op5_repeats, op6_language, op7_decontamination, op8_host_rules, op9_chat_format, op10_toxicity)}


OP3_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), shingles AS (
  SELECT DISTINCT doc_id, md5(array_to_string(w[i : i + 4], ' ')) AS s
  FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(len(w) - 4, 1))) AS i FROM words WHERE len(w) > 0)
), sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id
), common AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL
), links AS (
  SELECT x, y FROM common JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 100 * k >= 85 * (p.n + q.n - k)
), edges AS (SELECT x, y FROM links UNION SELECT y, x FROM links
), reach(a, b) AS (
  SELECT doc_id, doc_id FROM documents UNION SELECT reach.a, edges.y FROM reach JOIN edges ON edges.x = reach.b
), best AS (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY a)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, component_id, doc_id = component_id AS kept
FROM best LEFT JOIN sizes USING (doc_id)
"""

OP7_SQL = r"""
WITH lowered AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), asked AS (
  SELECT CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), windows AS (
  SELECT DISTINCT item_id, least(10, len(w)) AS size, array_to_string(w[i : i + least(10, len(w)) - 1], ' ') AS said
  FROM (SELECT item_id, w, unnest(generate_series(1, len(w) - least(10, len(w)) + 1)) AS i FROM asked WHERE len(w) > 0)
), sizes AS (SELECT DISTINCT size FROM windows
), seen AS (
  SELECT doc_id, size, i, array_to_string(w[i : i + size - 1], ' ') AS said
  FROM (SELECT doc_id, w, size, unnest(generate_series(1, len(w) - size + 1)) AS i FROM lowered, sizes WHERE len(w) >= size)
), hits AS (
  SELECT s.doc_id, s.i, s.size, v.item_id FROM seen s JOIN windows v USING (size, said)
), covered AS (
  SELECT doc_id, count(DISTINCT k) AS n_hit FROM (SELECT doc_id, unnest(generate_series(i, i + size - 1)) AS k FROM hits) GROUP BY doc_id
), found AS (
  SELECT doc_id, count(DISTINCT item_id) AS n_items, array_to_string(list_sort(list_distinct(list(item_id))), ',') AS items FROM hits GROUP BY doc_id
)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM lowered LEFT JOIN covered USING (doc_id) LEFT JOIN found USING (doc_id)
"""

OP8_SQL = r"""
WITH words AS (
  SELECT doc_id, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), triples AS (
  SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, a, b, c) AS k
  FROM (SELECT doc_id, i, w[i] AS a, w[i + 1] AS b, w[i + 2] AS c FROM (SELECT doc_id, w, unnest(generate_series(1, len(w) - 2)) AS i FROM words WHERE len(w) >= 3))
), again AS (
  SELECT doc_id, count(DISTINCT j) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS j FROM triples WHERE k >= 2) GROUP BY doc_id
), lines AS (
  SELECT doc_id, count(*) - count(DISTINCT line) AS n FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM words)
  WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY doc_id
), base AS (
  SELECT doc_id, source, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(length(array_to_string(w, '')), 0) AS BIGINT) AS word_chars,
         CAST(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(coalesce(lines.n, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(again.n, 0) AS BIGINT) AS n_repeat_words
  FROM words LEFT JOIN lines USING (doc_id) LEFT JOIN again USING (doc_id)
), judged AS (
  SELECT *, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed FROM base
), hosts AS (
  SELECT source, count(*) AS n, sum(CAST(base_failed AS INT)) AS f0, sum(CAST(10 * n_symbols > greatest(word_chars, 1) AS INT)) AS f1,
         sum(CAST(n_dup_lines >= 10 AND 20 * n_dup_lines > n_words AS INT)) AS f2 FROM judged GROUP BY source
), long AS (
  SELECT source, n, unnest([0, 1, 2]) AS rule, unnest([f0, f1, f2]) AS f FROM hosts
), prior AS (
  SELECT rule, least(greatest(sum(f) / sum(n), 0.001), 0.999) AS m, greatest(coalesce(var_pop(f / n), 0), 0.0001) AS v FROM long GROUP BY rule
), shrunk AS (
  SELECT source, (m * k + f) / (k + n) AS rate, k + n AS total
  FROM (SELECT long.*, m, least(greatest(m * (1 - m) / v - 1, 2), 1000) AS k FROM long JOIN prior USING (rule))
), verdict AS (
  SELECT source, bool_or(rate - 2 * sqrt(rate * (1 - rate) / (total + 1)) > 0.6) AS rejected FROM shrunk GROUP BY source
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, (NOT base_failed AND NOT coalesce(rejected, false)) AS kept
FROM judged LEFT JOIN verdict ON judged.source IS NOT DISTINCT FROM verdict.source
"""


OP9_SQL = r"""
WITH rows AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), conflict AS (
  SELECT conv_id, bool_or(contains(text, ' [/INST]') OR contains(text, '</s>') OR contains(text, '<</SYS>>') OR contains(text, '</r>')) AS escaped FROM rows GROUP BY conv_id
), coded AS (
  SELECT r.*, escaped, CASE WHEN escaped THEN replace(replace(replace(text, '%', '%25'), '<', '%3C'), '[', '%5B') ELSE text END AS said,
    replace(replace(replace(replace(replace(role, '%', '%25'), '<', '%3C'), '[', '%5B'), '>', '%3E'), ' ', '%20') AS named
  FROM rows r JOIN conflict USING (conv_id)
), done AS (
  SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text) AS turns,
    coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '') AS loss,
    max(CASE WHEN escaped THEN 7 ELSE 3 END) + sum(length(said) + CASE role WHEN 'user' THEN 15 WHEN 'assistant' THEN 7 WHEN 'system' THEN 15 ELSE 8 + length(named) END) AS chars
  FROM coded GROUP BY conv_id
)
SELECT conv_id, n_turns, sha256(turns) AS turns_sha256, CAST(length(loss) AS BIGINT) AS loss_chars, sha256(loss) AS loss_sha256, CAST(chars AS BIGINT) AS formatted_chars FROM done
"""


def oracle_sql() -> dict[str, str]:
    return {"op3_near_duplicates": OP3_SQL, "op7_decontamination": OP7_SQL, "op8_host_rules": OP8_SQL, "op9_chat_format": OP9_SQL}
