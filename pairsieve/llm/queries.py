"""The registered query of each operator, with production parameters, and the SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm import bpe, exact_dedup, html_extract, lm, mixing, quality, records, shards, simhash, toxicity
from pairsieve.llm.texts import id_share
from pairsieve.runtime import table


def tokenizer_path() -> str:
    from pairsieve import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_virtual_slots(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = shards.assign(table(spark, sf_dir, "documents").select("doc_id", "text"), 16)
    return rows.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("place").cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"), "virtual_slot",
    )


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.train(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))
    return toxicity.scored(docs, model).select(
        "doc_id",
        (id_share(F.col("doc_id"), 3) == 1).alias("held_out"),
        "score",
        (F.col("score") >= toxicity.REJECT_AT).cast("int").alias("predicted"),
    )


def op3_grace_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.verdicts(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_poisson_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    copies = mixing.replicate(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return copies.select("doc_id", "source", "n_copies", "copy", F.md5("text").alias("text_md5"))


def op5_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = quality.verdicts(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return rows.withColumn("host_rate", F.round("host_rate", 6))


def op6_log_bilinear(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.scores(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op7_text_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_copies(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id"
    )


def op9_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder, index = records.write_records(table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_path())
    return records.read_records(index, folder).select("doc_id", "start", "n_tokens", "ids_crc32")


def op10_word_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip_digest(table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_path())


def queries() -> dict:
    found = [
        op1_virtual_slots, op2_toxicity, op3_grace_dedup, op4_poisson_mixing, op5_host_rules,
        op6_log_bilinear, op7_text_ratio, op8_simhash, op9_records, op10_word_table,
    ]
    return {f.__name__: f for f in found}


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP3_SQL = f"""
WITH t AS (SELECT doc_id, sha256({_LOWER}) AS text_sha256 FROM documents),
g AS (SELECT text_sha256, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY text_sha256)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM t JOIN g USING (text_sha256)
"""

OP4_SQL = """
WITH s AS (SELECT source, count(*) AS n FROM documents GROUP BY source),
r AS (SELECT source, (SELECT sum(n) FROM s) * sqrt(n) / ((SELECT sum(sqrt(n)) FROM s) * n) AS rate FROM s),
p AS (SELECT source, rate, unnest(range(0, CAST(ceil(rate + 12 * sqrt(rate) + 20) AS BIGINT) + 1)) AS k FROM r),
c AS (SELECT source, k, sum(exp(k * ln(rate) - rate - lgamma(k + 1))) OVER (PARTITION BY source ORDER BY k) AS cdf FROM p),
u AS (SELECT doc_id, source, text,
      (CAST('0x' || substr(md5('17:' || doc_id), 1, 8) AS BIGINT) + 0.5::DOUBLE) / 4294967296.0::DOUBLE AS u FROM documents),
d AS (SELECT u.doc_id, u.source, any_value(u.text) AS text, count(*) AS n_copies
      FROM u JOIN c ON u.source = c.source AND c.cdf <= u.u GROUP BY u.doc_id, u.source)
SELECT doc_id, source, n_copies, unnest(range(1, n_copies + 1)) AS copy, md5(text) AS text_md5 FROM d
"""


OP5_SQL = r"""
WITH t AS (SELECT doc_id, source, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
l AS (SELECT doc_id, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM t),
g AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, a, b, c) AS n FROM (
  SELECT doc_id, i, w[i] AS a, w[i + 1] AS b, w[i + 2] AS c FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM t))),
r AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM g WHERE n > 1) GROUP BY doc_id),
f AS (SELECT t.doc_id, source, len(w)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
  (length(text) - length(translate(text, '#*$%&|<>', '')))::BIGINT AS n_symbols, len(lines) AS n_lines, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
  coalesce(r.n, 0)::BIGINT AS n_repeat_words FROM t JOIN l USING (doc_id) LEFT JOIN r USING (doc_id)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM f),
k AS (SELECT source, unnest([
  {'rule': 1, 'failed': n_words < 50}, {'rule': 2, 'failed': 100 * n_repeat_words > 50 * n_words}, {'rule': 3, 'failed': 10 * n_symbols > n_words},
  {'rule': 4, 'failed': 10 * n_dup_lines > 3 * n_lines}, {'rule': 5, 'failed': word_chars < 2 * n_words OR word_chars > 12 * n_words}]) AS x FROM b),
h AS (SELECT source, x.rule AS rule, count(*)::DOUBLE AS n, sum(x.failed::INTEGER)::DOUBLE AS failed FROM k GROUP BY source, x.rule),
m AS (SELECT rule, sum(failed) / sum(n) AS mean, sum(n * (failed / n) * (failed / n)) / sum(n) AS square, sum(n) AS rows, count(*) AS hosts, sum(n * n) AS nn FROM h GROUP BY rule),
v AS (SELECT rule, mean, mean * (1 - mean) AS noise, (greatest(square - mean * mean, 0) - mean * (1 - mean) * hosts / rows)
  / greatest(1 - nn / (rows * rows), 1e-9) AS between_hosts FROM m),
p AS (SELECT rule, mean, noise, CASE WHEN between_hosts > 0 THEN least(greatest(noise / between_hosts - 1, 1), 1e6) ELSE 1e6 END AS strength FROM v),
s AS (SELECT source, (failed + mean * strength) / (n + strength) AS rate, least(greatest(mean + 2 * sqrt(noise / (strength + 1)), 0.3), 0.5) AS most FROM h JOIN p USING (rule)),
w AS (SELECT source, arg_max(rate, rate - most) AS rate, max(rate > most) AS rejected FROM s GROUP BY source)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, round(rate, 6) AS host_rate, rejected AS host_rejected,
  NOT base_failed AND NOT rejected AS kept FROM b JOIN w ON w.source IS NOT DISTINCT FROM b.source
"""


def oracle_sql() -> dict[str, str]:
    return {"op3_grace_dedup": OP3_SQL, "op4_poisson_mixing": OP4_SQL, "op5_host_rules": OP5_SQL}
