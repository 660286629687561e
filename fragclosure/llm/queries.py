"""The registered queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, embeddings, fingerprints, jaccard, licenses, lm, packing, substrings, toxicity, urls
from .common import ship_package

WORD_BPE, SPACED_BPE = "word_bpe_49k.json", "byte_bpe_multi_50k.tiktoken"

#: The rules of hosts and paths.
RULES = {"net/": "block", "example.net/en/": "allow", "example.com/de/": "block", "org/fr/": "allow"}
#: Sites that the method blocks where no rule fits.
BLOCKED = tuple(f"{name}.example.{end}" for name in ("ads-track", "adult-x", "casino-win", "cheap-pills", "free-bets", "spam-farm") for end in ("com", "net", "org"))


def vocabulary(name: str = WORD_BPE) -> str:
    from fragclosure import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    ship_package(spark)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def op1_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(_read(spark, sf_dir, "documents"), vocabulary(), capacity=2048, end_id=0).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op2_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(_read(spark, sf_dir, "documents"), vocabulary())


def op3_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.join(_read(spark, sf_dir, "documents"))


def op4_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edit_study(_read(spark, sf_dir, "documents"))


def op5_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.near_duplicates(_read(spark, sf_dir, "embeddings"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.judge(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op7_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.dedup(_read(spark, sf_dir, "documents"))


def op8_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score(_read(spark, sf_dir, "documents"), vocabulary(SPACED_BPE))


def op9_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(_read(spark, sf_dir, "pages"), RULES, BLOCKED)


def op10_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(_read(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ops = (op1_pack, op2_bpe, op3_jaccard, op4_fingerprint, op5_embeddings, op6_toxicity, op7_substrings, op8_lm, op9_urls, op10_licenses)
    return {f.__name__: f for f in ops}


#: Windows of 13 words by equality of the words themselves; the earliest document that holds one owns it.
OP7_SQL = r"""
WITH words AS (SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
places AS (SELECT doc_id, unnest(range(0, greatest(len(w) - 12, 0))) AS p, w FROM words),
windows AS (SELECT doc_id, p, list_slice(w, p + 1, p + 13) AS s FROM places),
owned AS (SELECT doc_id, p, min(doc_id) OVER (PARTITION BY s) AS owner FROM windows),
gone AS (SELECT DISTINCT doc_id, unnest(range(p, p + 13)) AS p FROM owned WHERE owner < doc_id),
all_words AS (SELECT doc_id, unnest(range(0, len(w))) AS p, unnest(w) AS word FROM words),
marked AS (SELECT a.doc_id, a.p, a.word, g.p IS NOT NULL AS gone FROM all_words a LEFT JOIN gone g ON a.doc_id = g.doc_id AND a.p = g.p),
kept AS (SELECT doc_id, count(*) FILTER (gone) AS n_removed, coalesce(string_agg(word, ' ' ORDER BY p) FILTER (NOT gone), '') AS kept FROM marked GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM words LEFT JOIN kept USING (doc_id)"""


def _op9_sql() -> str:
    rules = ", ".join(f"('{k}', '{urls.split_entry(k)[0]}', '{urls.split_entry(k)[1]}', '{v}')" for k, v in RULES.items())
    blocked = ", ".join(f"('{b}')" for b in BLOCKED)
    fits = "(u.host = {0} OR ends_with(u.host, '.' || {0}))"
    return rf"""
WITH rules(rule, host, path, verdict) AS (VALUES {rules}), blocked(host) AS (VALUES {blocked}),
urls AS (SELECT page_id, translate(regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 1), '{urls.UPPER}', '{urls.LOWER}') AS host, regexp_extract(coalesce(url, ''), '(?s)^.*?://([^/?#]*)([^?#]*)', 2) AS path FROM pages),
fitting AS (SELECT u.page_id, arg_max(r.rule, length(r.host) + length(r.path)) AS rule, arg_max(r.verdict, length(r.host) + length(r.path)) AS verdict
  FROM urls u JOIN rules r ON {fits.format("r.host")} AND starts_with(u.path, r.path) GROUP BY u.page_id),
listed AS (SELECT DISTINCT u.page_id FROM urls u JOIN blocked b ON {fits.format("b.host")})
SELECT u.page_id, u.host, u.path, f.rule, coalesce(f.verdict, CASE WHEN l.page_id IS NULL THEN 'allow' ELSE 'block' END) AS verdict
FROM urls u LEFT JOIN fitting f USING (page_id) LEFT JOIN listed l USING (page_id)"""


#: All pairs of valid vectors in double precision; components by repeated minima over links.
OP5_SQL = """
WITH RECURSIVE sound AS (SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
units AS (SELECT vec_id, list_transform(v, lambda x: x / sqrt(list_dot_product(v, v))) AS u FROM sound),
links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM units a JOIN units b ON a.vec_id <> b.vec_id AND list_dot_product(a.u, b.u) >= 0.9),
reach(a, b) AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a),
parts AS (SELECT a AS vec_id, min(b) AS low FROM reach GROUP BY a), n AS (SELECT a AS vec_id, count(*) AS n_links FROM links GROUP BY a)
SELECT e.vec_id, coalesce(n_links, 0)::BIGINT AS n_links, least(e.vec_id, coalesce(low, e.vec_id)) AS component_id, e.vec_id = least(e.vec_id, coalesce(low, e.vec_id)) AS kept
FROM embeddings e LEFT JOIN n USING (vec_id) LEFT JOIN parts USING (vec_id)"""


def oracle_sql() -> dict[str, str]:
    return {"op5_embeddings": OP5_SQL, "op7_substrings": OP7_SQL, "op9_urls": _op9_sql(), "op10_licenses": licenses.oracle()}
