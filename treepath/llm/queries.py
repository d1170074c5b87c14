"""The operators over whole tables, with production parameters; and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import classifier, decontam, license_scan, line_dedup, packing, quality_rules, secret_scan, simhash, suffix_dedup, wordpiece
from .store import documents


def tokenizer_file(name: str = "word_bpe_49k.json") -> str:
    from treepath import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    # as its SQL: runs of two lines only
    out = line_dedup.dedup_lines(documents(spark, sf_dir, "doc_id", "text"), counts=("n_lines", "n_removed"), solo=None)
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classifier.score(documents(spark, sf_dir, "doc_id", "text"), documents(spark, sf_dir, "doc_id", "quality", table="labels"))


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir, "doc_id", "text"), tokenizer_file())


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(documents(spark, sf_dir, "doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.secrets(documents(spark, sf_dir, "doc_id", "text", "source"))


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.detect(documents(spark, sf_dir, "doc_id", "text")).drop("detections")


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wordpiece.token_counts(documents(spark, sf_dir, "doc_id", "text"), wordpiece.vocabulary(tokenizer_file()))


def op8_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(documents(spark, sf_dir, "doc_id", "text"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(documents(spark, sf_dir, "doc_id", "text"))


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.overlaps(documents(spark, sf_dir, "doc_id", "text"), documents(spark, sf_dir, "item_id", "text", table="benchmark"))


def queries() -> dict:
    own = [op1_line_dedup, op2_quality_classifier, op3_packing, op4_simhash, op5_secret_scan, op6_license_scan, op7_token_counts, op8_suffix_dedup, op9_quality_rules, op10_decontamination]
    return {f.__name__: f for f in own}


_SOLID = r"regexp_matches(x, '[^\x20\x09-\x0D]')"

#: Runs of two lines that an earlier place has too.
OP1 = rf"""
WITH lines AS (
  SELECT doc_id, i, x FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents WHERE text IS NOT NULL)
), solid AS (
  SELECT doc_id, i, x, row_number() OVER (PARTITION BY doc_id ORDER BY i) AS p FROM lines WHERE {_SOLID}
), runs AS (
  SELECT doc_id, p, i, x || chr(10) || lead(x) OVER w AS run, lead(i) OVER w AS i2 FROM solid WINDOW w AS (PARTITION BY doc_id ORDER BY p)
), later AS (
  SELECT doc_id, i, i2 FROM (SELECT *, row_number() OVER (PARTITION BY run ORDER BY doc_id, p) AS k FROM runs WHERE run IS NOT NULL) WHERE k > 1
), cut AS (
  SELECT doc_id, i FROM later UNION SELECT doc_id, i2 FROM later
), kept AS (
  SELECT l.doc_id, string_agg(l.x, chr(10) ORDER BY l.i) AS t FROM lines l LEFT JOIN cut c ON l.doc_id = c.doc_id AND l.i = c.i WHERE c.i IS NULL GROUP BY l.doc_id
)
SELECT d.doc_id, coalesce(len(string_split(d.text, chr(10))), 0)::BIGINT AS n_lines, coalesce((SELECT count(*) FROM cut c WHERE c.doc_id = d.doc_id), 0)::BIGINT AS n_removed, sha256(coalesce(k.t, '')) AS kept_sha256
FROM documents d LEFT JOIN kept k ON d.doc_id = k.doc_id"""

_AZ = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"
_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), {az}), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')".replace("{az}", _AZ)

OP10 = rf"""
WITH w AS (SELECT doc_id, {_WORDS} AS ws FROM documents),
items AS (SELECT item_id, {_WORDS} AS ws FROM benchmark),
windows AS (
  SELECT DISTINCT item_id, least(len(ws), 10) AS m, array_to_string(ws[s : s + least(len(ws), 10) - 1], ' ') AS win
  FROM (SELECT item_id, ws, unnest(range(1, greatest(len(ws) - 9, 1) + 1)) AS s FROM items WHERE len(ws) > 0)
), sizes AS (SELECT DISTINCT m FROM windows),
spots AS (
  SELECT doc_id, s, m, array_to_string(ws[s : s + m - 1], ' ') AS win FROM (SELECT doc_id, ws, m, unnest(range(1, len(ws) - m + 2)) AS s FROM w, sizes WHERE len(ws) >= m)
), hits AS (SELECT t.doc_id, t.s, t.m, n.item_id FROM spots t JOIN windows n ON t.m = n.m AND t.win = n.win),
marked AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + m)) AS p FROM hits) GROUP BY doc_id),
who AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS i FROM hits) GROUP BY doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM w LEFT JOIN marked USING (doc_id) LEFT JOIN who USING (doc_id)"""

OP8 = """
WITH b AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
starts AS (SELECT doc_id, p, substr(h, 2 * p + 1, 100) AS win FROM (SELECT doc_id, h, unnest(range(0, length(h) // 2 - 49)) AS p FROM b WHERE length(h) >= 100)),
least_doc AS (SELECT md5(win) AS k, min(doc_id) AS d, count(*) AS n FROM starts GROUP BY 1 HAVING count(*) > 1),
hit AS (SELECT s.doc_id, s.p FROM starts s JOIN least_doc l ON md5(s.win) = l.k WHERE s.doc_id > l.d),
islands AS (SELECT doc_id, p, p - lag(p) OVER (PARTITION BY doc_id ORDER BY p) AS gap FROM hit),
grouped AS (SELECT doc_id, p, sum(CASE WHEN gap IS NULL OR gap > 50 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY p) AS g FROM islands),
spans AS (SELECT doc_id, g, min(p) AS a, max(p) + 50 AS z FROM grouped GROUP BY doc_id, g),
pieces AS (SELECT s.doc_id, s.a, substr(b.h, 2 * coalesce(lag(s.z) OVER (PARTITION BY s.doc_id ORDER BY s.a), 0) + 1, 2 * (s.a - coalesce(lag(s.z) OVER (PARTITION BY s.doc_id ORDER BY s.a), 0))) AS before FROM spans s JOIN b ON s.doc_id = b.doc_id),
cut AS (SELECT doc_id, string_agg(before, '' ORDER BY a) AS head FROM pieces GROUP BY doc_id),
total AS (SELECT doc_id, count(*) AS n_spans, sum(z - a) AS n_removed, max(z) AS z FROM spans GROUP BY doc_id)
SELECT b.doc_id, (length(h) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(head, '') || substr(h, 2 * coalesce(z, 0) + 1))) AS kept_sha256
FROM b LEFT JOIN cut USING (doc_id) LEFT JOIN total USING (doc_id)"""


def oracle_sql() -> dict[str, str]:
    return {"op1_line_dedup": OP1, "op8_suffix_dedup": OP8, "op10_decontamination": OP10}
