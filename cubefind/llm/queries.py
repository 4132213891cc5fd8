"""The thin queries of this folder's operators on the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind import _tokenizer_assets

    from cubefind.llm.packing import pack

    packed = pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return packed.assignment.drop("row_id")


def op2_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.kneser_ney import fold, train_and_score

    return train_and_score(table(spark, sf_dir, "documents"), fold(7, 2))


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.suffix_dedup import remove_repeats

    return remove_repeats(table(spark, sf_dir, "documents")).select(
        "doc_id",
        "n_bytes",
        (F.col("n_bytes") - F.octet_length("kept")).cast("long").alias("n_removed"),
        F.size("spans").cast("long").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
    )


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.simhash import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents")).drop("row_id")


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.chunk_recipes import equal_texts

    return equal_texts(table(spark, sf_dir, "documents")).drop("row_id", "keep_row", "n_chunks")


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.line_chunks import remove_repeated_lines

    out = remove_repeated_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "lines_seen", "lines_removed", F.octet_length("text").cast("long").alias("kept_bytes"), F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.decontaminate import contamination

    found = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"),
        (F.col("n_hit") > 0).alias("contaminated"),
    )


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.warc import round_trip

    return round_trip(table(spark, sf_dir, "pages"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.kneser_ney import fold
    from cubefind.llm.toxicity import score, train

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = train(docs, table(spark, sf_dir, "labels").where(~fold(3, 1)))
    scored = score(docs, model)
    return scored.select("doc_id", fold(3, 1).alias("held_out"), F.col("toxic_score").alias("score"), (F.col("toxic_score") >= 0.7).cast("int").alias("predicted"), F.size("sentences").cast("long").alias("n_offending"))


RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block")]


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubefind.llm.url_filter import judge

    return judge(table(spark, sf_dir, "pages"), RULES).drop("row_id")


QUERIES = {
    "op1_packing": op1_packing,
    "op2_lm_scoring": op2_lm_scoring,
    "op3_suffix_dedup": op3_suffix_dedup,
    "op4_warc": op4_warc,
    "op5_simhash": op5_simhash,
    "op6_toxicity": op6_toxicity,
    "op7_exact_dedup": op7_exact_dedup,
    "op8_line_dedup": op8_line_dedup,
    "op9_url_filter": op9_url_filter,
    "op10_decontamination": op10_decontamination,
}
SQL = {
    "op3_suffix_dedup": r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents
), w AS (
  SELECT r, i, hash(substr(h, 2 * i + 1, 400)) AS k, md5(substr(h, 2 * i + 1, 400)) AS m FROM d, unnest(range(0, n - 199)) AS u(i) WHERE n >= 200
), twice AS (
  SELECT k, m FROM w GROUP BY k, m HAVING count(*) > 1
), hit AS (
  SELECT r, i, lag(i) OVER (PARTITION BY r ORDER BY i) AS before FROM w JOIN twice USING (k, m)
), island AS (
  SELECT r, i, sum(CASE WHEN before IS NULL OR i - before > 200 THEN 1 ELSE 0 END) OVER (PARTITION BY r ORDER BY i) AS g FROM hit
), run AS (
  SELECT r, min(i) AS s, max(i) + 200 AS e FROM island GROUP BY r, g
), piece AS (
  SELECT r, coalesce(lag(e) OVER (PARTITION BY r ORDER BY s), 0) AS a, s AS b FROM run
  UNION ALL SELECT r, coalesce((SELECT max(e) FROM run WHERE run.r = d.r), 0), n FROM d
), kept AS (
  SELECT r, string_agg(substr(h, (2 * a + 1)::BIGINT, (2 * (b - a))::BIGINT), '' ORDER BY a) AS k FROM piece JOIN d USING (r) GROUP BY r
), gone AS (SELECT r, sum(e - s) AS n_removed, count(*) AS n_spans FROM run GROUP BY r)
SELECT doc_id, n::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(k)) AS kept_sha256
FROM d JOIN kept USING (r) LEFT JOIN gone USING (r)""",
    "op4_warc": r"""
WITH p AS (
  SELECT page_id, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages
), f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest, payload_bytes) AS first FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 100 AND first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND first <> page_id THEN first END AS refers_to FROM f""",
    "op7_exact_dedup": r"""
WITH n AS (
  SELECT doc_id, coalesce(text, '') AS t, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS x FROM documents
), r AS (
  SELECT doc_id, x, length(t) AS len, count(*) OVER (PARTITION BY x) AS group_size,
         row_number() OVER (PARTITION BY x ORDER BY length(t) DESC, doc_id NULLS LAST) AS k,
         first_value(doc_id) OVER (PARTITION BY x ORDER BY length(t) DESC, doc_id NULLS LAST) AS keep_id
  FROM n
)
SELECT doc_id, keep_id, group_size, k = 1 AS kept, sha256(x) AS text_sha256 FROM r""",
    "op10_decontamination": r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), win AS (
  SELECT item_id, w[i : i + least(len(w), 10) - 1] AS x, least(len(w), 10) AS n
  FROM b, unnest(range(1, greatest(len(w) - 10 + 1, 1) + 1)) AS u(i) WHERE len(w) > 0
), sizes AS (SELECT DISTINCT n FROM win), pos AS (
  SELECT r, n, i, w[i : i + n - 1] AS x FROM d, sizes, unnest(range(1, len(w) - n + 2)) AS u(i) WHERE len(w) >= n
), hit AS (
  SELECT DISTINCT r, i, pos.n, item_id FROM pos JOIN win ON pos.x = win.x
), covered AS (
  SELECT r, count(DISTINCT p) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS p FROM hit) GROUP BY r
), found AS (
  SELECT r, count(DISTINCT item_id::varchar) AS n_items, string_agg(DISTINCT item_id::varchar, ',' ORDER BY item_id::varchar) AS ids FROM hit GROUP BY r
)
SELECT doc_id, len(w)::bigint AS n_words, coalesce(n_hit, 0)::bigint AS n_hit, coalesce(n_items, 0)::bigint AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN covered USING (r) LEFT JOIN found USING (r)""",
}
