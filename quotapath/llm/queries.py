"""Thin queries of the operators, with production parameters, over their whole tables."""

from __future__ import annotations

from quotapath import _tokenizer_assets
from pyspark.sql import functions as F

from . import bpe, decontaminate, html_extract, langid, lines, ogg, simhash, substring, toxicity, warc
from .common import table


def op1_toxicity(spark, sf_dir):
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_html_extract(spark, sf_dir):
    return html_extract.main_text(table(spark, sf_dir, "pages"))


def op3_simhash(spark, sf_dir):
    got = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return got.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op4_warc(spark, sf_dir):
    return warc.round_trip(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op5_substring(spark, sf_dir):
    got = substring.remove_repeats(table(spark, sf_dir, "documents"), digest=True)
    return got.select("doc_id", "n_words", "n_removed", "kept_sha256")


def op6_lines(spark, sf_dir):
    return lines.drop_common_lines(table(spark, sf_dir, "documents"), min_docs=10, digest=True)


def op7_ogg(spark, sf_dir):
    return ogg.read_ogg(ogg.to_ogg(table(spark, sf_dir, "documents")))


def op8_bpe(spark, sf_dir):
    return bpe.round_trip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op9_decontaminate(spark, sf_dir):
    return decontaminate.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_langid(spark, sf_dir):
    return langid.identify(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_toxicity, op2_html_extract, op3_simhash, op4_warc, op5_substring, op6_lines, op7_ogg, op8_bpe, op9_decontaminate, op10_langid)}

ORACLE_SQL: dict[str, str] = {}

ORACLE_SQL["op4_warc"] = """
WITH p AS (
  SELECT page_id, encode(coalesce(html, '')) AS payload FROM pages
), facts AS (
  SELECT page_id, CAST(octet_length(payload) AS BIGINT) AS payload_bytes, lower(sha1(payload)) AS payload_digest FROM p
), named AS (
  SELECT *, CASE WHEN payload_bytes >= 1000 THEN max(page_id) OVER (PARTITION BY payload_digest, payload_bytes) END AS keeper FROM facts
)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN keeper IS DISTINCT FROM page_id AND keeper IS NOT NULL THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN keeper IS DISTINCT FROM page_id THEN keeper END AS refers_to
FROM named
"""

ORACLE_SQL["op5_substring"] = r"""
WITH docs AS (
  SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents
), windows AS (
  SELECT rid, doc_id, i, array_to_string(ws[i:i + 49], ' ') AS w
  FROM (SELECT *, unnest(range(1, len(ws) - 48)) AS i FROM docs)
), firsts AS (
  SELECT w, min(doc_id) AS first_id FROM windows GROUP BY w
), gone AS (
  SELECT DISTINCT rid, i + o AS pos
  FROM (SELECT rid, i, unnest(range(0, 50)) AS o FROM windows JOIN firsts USING (w) WHERE first_id < doc_id)
), words AS (
  SELECT rid, unnest(ws) AS word, generate_subscripts(ws, 1) AS pos FROM docs
), kept AS (
  SELECT words.rid, count(*) FILTER (WHERE gone.pos IS NOT NULL) AS n_removed,
         string_agg(word, ' ' ORDER BY words.pos) FILTER (WHERE gone.pos IS NULL) AS kept
  FROM words LEFT JOIN gone ON words.rid = gone.rid AND words.pos = gone.pos GROUP BY words.rid
)
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM docs LEFT JOIN kept USING (rid)
"""

ORACLE_SQL["op6_lines"] = r"""
WITH docs AS (
  SELECT row_number() OVER () AS rid, doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents
), lines AS (
  SELECT rid, doc_id, generate_subscripts(ls, 1) AS pos, unnest(ls) AS line FROM docs
), keyed AS (
  SELECT *, translate(trim(line, chr(9) || chr(10) || chr(11) || chr(12) || chr(13) || ' '), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines
), common AS (
  SELECT k FROM keyed WHERE k <> '' GROUP BY k HAVING count(DISTINCT rid) >= 10
), marked AS (
  SELECT keyed.*, common.k IS NOT NULL AS gone FROM keyed LEFT JOIN common USING (k)
)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY rid, doc_id
"""
