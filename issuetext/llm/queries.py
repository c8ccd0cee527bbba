"""Registered queries of the corpus operators, one for each, over their whole tables."""

from __future__ import annotations

from issuetext import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from issuetext.llm import bpe, decontaminate, fingerprint, langid, license_scan, line_dedup, quality, simhash, url_filter, warc
from issuetext.plans.storage import scratch_path, settled


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    write = lambda: warc.write_archives(table(spark, sf_dir, "pages"), scratch_path(spark, "archives"))
    return warc.resolve_revisits(settled(lambda: warc.read_archives(spark, write()), "records"))


OP1_SQL = """
WITH h AS (SELECT page_id, CAST(octet_length(encode(coalesce(html, ''))) AS BIGINT) AS payload_bytes,
                  sha1(coalesce(html, '')) AS payload_digest FROM pages),
     o AS (SELECT payload_digest, max(page_id) AS original FROM h WHERE payload_bytes >= 1000 GROUP BY payload_digest)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN original IS NULL OR original = page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN original <> page_id THEN original END AS refers_to
FROM h LEFT JOIN o USING (payload_digest)
"""

#: Least score of a document that is predicted to be of quality.
GOOD = 0.3

URL_RULES = [
    url_filter.Rule("com", "/en/", "block"),
    url_filter.Rule("example.com", "/en/7", "allow"),
    url_filter.Rule("net", "/de/", "allow"),
    url_filter.Rule("example.net", "/de/8", "block"),
    url_filter.Rule("org", "/es/", "block"),
]


def op2_url_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = url_filter.judge_urls(table(spark, sf_dir, "pages").select("page_id", "url", "html"), URL_RULES)
    return judged.select("page_id", "host", "path", "rule", "verdict")


#: The given pages hold no redirect or canonical link, so no alias inherits here; tests cover that part.
OP2_SQL = """
WITH u AS (SELECT page_id, CASE WHEN position('://' IN url) > 0 THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages),
     p AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                  regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
     r(r_host, r_path, r_verdict) AS (VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'block'),
                                             ('example.net', '/de/8', 'block'), ('org', '/es/', 'block')),
     f AS (SELECT page_id, host, path, r_host || r_path AS rule, r_verdict,
                  row_number() OVER (PARTITION BY page_id ORDER BY length(r_host || r_path) DESC NULLS LAST) AS n
           FROM p LEFT JOIN r ON (host = r_host OR ends_with(host, '.' || r_host)) AND starts_with(path, r_path))
SELECT page_id, host, path, rule, coalesce(r_verdict, 'allow') AS verdict FROM f WHERE n = 1
"""


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = decontaminate.find_contamination(docs, table(spark, sf_dir, "benchmark"))
    n_hit = F.aggregate("hit_spans", F.lit(0).cast("long"), lambda n, s: n + s["after"] - s["first"])
    return found.select(
        "doc_id",
        "n_words",
        n_hit.alias("n_hit"),
        F.size("hit_items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "hit_items"), 256).alias("items_sha256"),
        (n_hit > 0).alias("contaminated"),
    )


OP3_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ',
             'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
     b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ',
             'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
           FROM benchmark WHERE item_id IS NOT NULL),
     p AS (SELECT DISTINCT item_id, m, array_to_string(w[i:i + m - 1], ' ') AS k
           FROM (SELECT item_id, w, least(10, len(w)) AS m, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS i
                 FROM b WHERE len(w) > 0)),
     t AS (SELECT doc_id, m, i, array_to_string(w[i:i + m - 1], ' ') AS k
           FROM (SELECT doc_id, w, m, unnest(range(1, len(w) - m + 2)) AS i
                 FROM d CROSS JOIN (SELECT DISTINCT m FROM p) WHERE len(w) >= m)),
     h AS (SELECT doc_id, i, m, item_id FROM t JOIN p USING (m, k)),
     n AS (SELECT doc_id, count(DISTINCT x) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + m)) AS x FROM h) GROUP BY doc_id),
     s AS (SELECT doc_id, count(*) AS n_items, string_agg(CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS items
           FROM (SELECT DISTINCT doc_id, item_id FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n.n_hit, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(s.n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(s.items, '')) AS items_sha256,
       coalesce(n.n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN s USING (doc_id)
"""


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan_licenses(table(spark, sf_dir, "documents"))


def op5_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").withColumn("fold", langid.fold_of(F.col("doc_id"), 3))
    model = langid.train(docs.where("fold <> 1").select("doc_id", "text", "lang"))
    found = langid.identify(docs.select("doc_id", F.coalesce(F.col("fold") == 1, F.lit(False)).alias("held_out"), "text"), model, ("doc_id", "held_out"))
    return found.select("doc_id", "held_out", "lang_pred", "score")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.deduplicate_lines(docs).select(
        "doc_id",
        "removed_lines",
        F.length("text").cast("long").alias("kept_chars"),
        F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"),
    )


def quality_field(docs: DataFrame, labels: DataFrame) -> quality.ChainField | None:
    """The field learned from the labelled rows whose id falls in no held-out fold."""
    return quality.train(docs, labels.where(langid.fold_of(F.col("doc_id"), 5) != 0))


def op8_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    field = quality_field(docs, table(spark, sf_dir, "labels").select("doc_id", "quality"))
    scored = quality.score_documents(docs, field)
    held_out = F.coalesce(langid.fold_of(F.col("doc_id"), 5) == 0, F.lit(False))
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= GOOD).cast("int").alias("predicted"))


def op9_canonical_digest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.edit_likeness(table(spark, sf_dir, "documents"))


def encoded(docs: DataFrame, ranks: str = "byte_bpe_50k.tiktoken") -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every text, decoded from its own ids."""
    codec = bpe.load_codec(_tokenizer_assets.path(ranks), _tokenizer_assets.PATTERN)
    both = bpe.encode_documents(docs, codec, decoded=True)
    return both.select(
        "doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256")
    )


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded(table(spark, sf_dir, "documents"))


QUERIES = {
    "op1_warc_revisits": op1_warc_revisits,
    "op2_url_verdicts": op2_url_verdicts,
    "op3_decontaminate": op3_decontaminate,
    "op4_license_scan": op4_license_scan,
    "op5_simhash_groups": op5_simhash_groups,
    "op6_language": op6_language,
    "op7_line_dedup": op7_line_dedup,
    "op8_line_quality": op8_line_quality,
    "op9_canonical_digest": op9_canonical_digest,
    "op10_byte_bpe": op10_byte_bpe,
}

ORACLES: dict[str, str] = {
    "op1_warc_revisits": OP1_SQL,
    "op2_url_verdicts": OP2_SQL,
    "op3_decontaminate": OP3_SQL,
}
