"""The queries op1..op10 and, where SQL can say it, the same in DuckDB's SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, licenses, media, mixing, quality_crf, simhash, substring_dedup, suffix_dedup, tokens, warc
from .common import table

TOKENIZER = "byte_bpe_50k.json"


def tokenizer_path(name: str = TOKENIZER) -> str:
    from encplan import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_word_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring_dedup.dedup_words(table(spark, sf_dir, "documents"), width=13)
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


def op2_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    shards = tokens.write_shards(table(spark, sf_dir, "documents"), tokenizer_path(), end_id=0)
    return tokens.read_shards(shards).select("doc_id", "start", "n_tokens", "ids_crc32")


def op3_telephony_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.digest(table(spark, sf_dir, "documents"))


def op4_warc_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op5_line_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality_crf.fit(docs, table(spark, sf_dir, "labels"))
    return quality_crf.score(docs, model)


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as files of a tree per source: the id's remainders place them one to three directories deep."""
    docs = table(spark, sf_dir, "documents")
    place = F.coalesce(F.col("doc_id"), F.lit(0))
    parts = F.array(F.col("lang"), F.concat(F.lit("d"), F.pmod(place, F.lit(17))), F.concat(F.lit("e"), F.pmod(place, F.lit(5))))
    path = F.concat_ws("/", F.col("source"), F.slice(parts, F.lit(1), F.pmod(place, F.lit(4)).cast("int")), F.concat(place, F.lit(".txt")))
    return licenses.scan(docs.select("doc_id", path.alias("path"), "text"))


def op7_byte_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = suffix_dedup.dedup_bytes(table(spark, sf_dir, "documents"), width=50)
    return out.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op8_simhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.near_components(table(spark, sf_dir, "documents"), size=3, distance=2)
    return out.select("doc_id", simhash.hex_code(F.col("code")).alias("fingerprint"), "component_id")


def op9_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_word_windows, op2_token_shards, op3_telephony_media, op4_warc_members, op5_line_crf, op6_license_scan, op7_byte_windows, op8_simhash_components, op9_benchmark_leaks, op10_source_mix)}

SQL: dict[str, str] = {
    "op1_word_windows": """
        WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
        x AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS p FROM d),
        k AS (SELECT *, string_agg(word, ' ') OVER f AS words, count(*) OVER f AS n FROM x WINDOW f AS (PARTITION BY doc_id ORDER BY p ROWS BETWEEN CURRENT ROW AND 12 FOLLOWING)),
        m AS (SELECT words, min(doc_id) AS least FROM k WHERE n = 13 GROUP BY words),
        c AS (SELECT k.doc_id, p, word, n = 13 AND least < k.doc_id AS copy FROM k JOIN m USING (words) UNION ALL SELECT doc_id, p, word, false FROM k WHERE words NOT IN (SELECT words FROM m)),
        g AS (SELECT *, bool_or(copy) OVER (PARTITION BY doc_id ORDER BY p ROWS BETWEEN 12 PRECEDING AND CURRENT ROW) AS gone FROM c),
        r AS (SELECT doc_id, count(*) FILTER (gone) AS n_removed, string_agg(word, ' ' ORDER BY p) FILTER (NOT gone) AS kept FROM g GROUP BY doc_id)
        SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN r USING (doc_id)""",
    "op7_byte_windows": """
        WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, CAST(octet_length(encode(coalesce(text, ''))) AS BIGINT) AS n FROM documents),
        x AS (SELECT doc_id, n, h, unnest(range(0, n, 512)) AS a FROM d),
        y AS (SELECT doc_id, n, a, substr(h, 2 * a + 1, 1122) AS part FROM x),
        z AS (SELECT *, unnest(range(0, least(512, n - a))) AS q FROM y),
        k AS (SELECT doc_id, a + q AS p, substr(part, 2 * q + 1, 2) AS byte, CASE WHEN a + q + 50 <= n THEN substr(part, 2 * q + 1, 100) END AS bytes FROM z),
        m AS (SELECT bytes, min(doc_id) AS least FROM k WHERE bytes IS NOT NULL GROUP BY bytes HAVING min(doc_id) < max(doc_id)),
        c AS (SELECT k.doc_id, p, byte, coalesce(least < k.doc_id, false) AS copy FROM k LEFT JOIN m USING (bytes)),
        g AS (SELECT *, bool_or(copy) OVER (PARTITION BY doc_id ORDER BY p ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) AS gone FROM c),
        s AS (SELECT *, gone AND NOT coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY p), false) AS begins FROM g),
        r AS (SELECT doc_id, count(*) FILTER (gone) AS n_removed, count(*) FILTER (begins) AS n_spans, string_agg(byte, '' ORDER BY p) FILTER (NOT gone) AS kept FROM s GROUP BY doc_id)
        SELECT d.doc_id, n AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(kept, ''))) AS kept_sha256 FROM d LEFT JOIN r USING (doc_id)""",
    "op4_warc_members": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
        d AS (SELECT page_id, CAST(octet_length(encode(body)) AS BIGINT) AS payload_bytes, sha256(body) AS payload_digest FROM p),
        m AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first_id FROM d)
        SELECT page_id, payload_bytes, payload_digest,
               CASE WHEN payload_bytes >= 100 AND first_id <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
               CASE WHEN payload_bytes >= 100 AND first_id <> page_id THEN first_id END AS refers_to
        FROM m""",
    "op10_source_mix": """
        WITH sized AS (
            SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size,
                   CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15) AS BIGINT) AS hash
            FROM documents),
        s0 AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
        s1 AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS rank FROM s0),
        s2 AS (SELECT *, [5.0, 2.0, 1.0][CAST((rank - 1) % 3 + 1 AS INT)]::DOUBLE AS weight, source_size * 2.0::DOUBLE AS most,
                      (sum(source_size) OVER ())::DOUBLE * 1.5::DOUBLE AS total FROM s1),
        s3 AS (SELECT *, most / weight AS fill FROM s2),
        s4 AS (SELECT *, sum(most) OVER (ORDER BY fill, rank ROWS UNBOUNDED PRECEDING)
                      + fill * coalesce(sum(weight) OVER (ORDER BY fill, rank ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0) <= total AS is_full FROM s3),
        s5 AS (SELECT *, CASE WHEN is_full THEN most ELSE (total - sum(CASE WHEN is_full THEN most ELSE 0 END) OVER ()) * weight
                      / sum(CASE WHEN is_full THEN 0 ELSE weight END) OVER () END AS target FROM s4),
        s6 AS (SELECT source, source_size, target, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS whole FROM s5),
        r AS (SELECT d.doc_id, d.size, d.source, d.hash, source_size, target, whole, target - whole * source_size AS rest,
                     sum(size) OVER (PARTITION BY d.source ORDER BY hash RANGE UNBOUNDED PRECEDING) AS upto,
                     sum(size) OVER (PARTITION BY d.source, hash) AS own
              FROM sized d JOIN s6 ON d.source IS NOT DISTINCT FROM s6.source),
        e AS (SELECT *, min(CASE WHEN upto > rest THEN upto END) OVER (PARTITION BY source) AS edge FROM r)
        SELECT doc_id, size, source, source_size, target,
               whole + CASE WHEN upto <= rest OR (upto = edge AND own > 0 AND own - (rest - (upto - own)) < rest - (upto - own)) THEN 1 ELSE 0 END AS copies,
               CAST((whole + CASE WHEN upto <= rest OR (upto = edge AND own > 0 AND own - (rest - (upto - own)) < rest - (upto - own)) THEN 1 ELSE 0 END) * size AS BIGINT) AS taken
        FROM e""",
}
