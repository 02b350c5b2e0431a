"""The operators of this subpackage as registered queries over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def op1_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree.llm.html_crf import extract

    return extract(_table(spark, sf_dir, "pages", "page_id", "url", "html"))


def op2_url_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree.llm.url_rules import judge

    return judge(_table(spark, sf_dir, "pages", "page_id", "url", "html"))


def op3_jaccard_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree.llm.jaccard_join import similar_components

    return similar_components(_table(spark, sf_dir, "documents", "doc_id", "text")).select("doc_id", "n_shingles", "component_id")


def op4_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree import _tokenizer_assets

    from keytree.llm.sstable import new_folder, read_shards, write_shards

    manifest = write_shards(_table(spark, sf_dir, "documents", "doc_id", "text"), new_folder(spark), _tokenizer_assets.path("byte_bpe_50k.json"))
    return read_shards(manifest).select("doc_id", "start", "n_tokens", "ids_crc32")


def op5_audio_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree.llm.audio import digests, store

    return digests(store(_table(spark, sf_dir, "documents", "doc_id", "text")))


def op6_unigram_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree import _tokenizer_assets

    from keytree.llm.unigram import encode

    return encode(_table(spark, sf_dir, "documents", "doc_id", "text"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree.llm.langid import Model, held_out

    docs = _table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    model = Model.train(docs.where(~held_out(F.col("doc_id"))))
    return model.predict(docs.select("doc_id", "text", held_out(F.col("doc_id")).alias("held_out")), "text", ["doc_id", "held_out"])


def op8_merkle_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree.llm.merkle import edited_fingerprints

    return edited_fingerprints(_table(spark, sf_dir, "documents", "doc_id", "text"))


def op9_fair_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from keytree.llm.fair_mix import mix

    return mix(_table(spark, sf_dir, "documents", "doc_id", "text", "source")).select("doc_id", "size", "source_size", "target", "taken")


def op10_cross_entropy_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Target: the documents labelled as of high quality and not toxic; background: all documents."""
    from keytree.llm.lm_diff import cross_entropy_difference

    good = _table(spark, sf_dir, "labels", "doc_id", "quality", "toxic").where("quality = 1 and coalesce(toxic, 0) = 0").select("doc_id")
    return cross_entropy_difference(_table(spark, sf_dir, "documents", "doc_id", "text"), good)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_main_text": op1_main_text,
    "op2_url_verdicts": op2_url_verdicts,
    "op3_jaccard_components": op3_jaccard_components,
    "op4_token_shards": op4_token_shards,
    "op5_audio_features": op5_audio_features,
    "op6_unigram_pieces": op6_unigram_pieces,
    "op7_language": op7_language,
    "op8_merkle_fingerprints": op8_merkle_fingerprints,
    "op9_fair_mix": op9_fair_mix,
    "op10_cross_entropy_difference": op10_cross_entropy_difference,
}

ORACLE_SQL: dict[str, str] = {
    "op2_url_verdicts": r"""
WITH RECURSIVE rules(action, host, path) AS (VALUES ('block', 'net', '/'), ('allow', 'example.net', '/en/'), ('block', 'example.com', '/de/'), ('allow', 'org', '/fr/')),
shown AS (SELECT url, regexp_replace(html, '(?is)<!--.*?(?:-->|\z)|<script\b.*?(?:</script\b|\z)|<style\b.*?(?:</style\b|\z)|<textarea\b.*?(?:</textarea\b|\z)|<template\b.*?(?:</template\b|\z)|<title\b.*?(?:</title\b|\z)', ' ', 'g') AS html FROM pages WHERE url LIKE '%://%' AND html IS NOT NULL),
tags AS (SELECT url, unnest(regexp_extract_all(html, '(?is)<(?:link|meta)\b[^>]*>')) AS tag FROM shown),
named AS (SELECT url, replace(regexp_extract(tag, '(?is)[\s"'';](?:href|url)\s*=\s*["'']?\s*([^"''\s>]+)', 1), '&amp;', '&') AS t FROM tags
  WHERE regexp_matches(tag, '(?is)^<link\b[^>]*\brel\s*=\s*["'']?[^"''>]*\bcanonical\b|^<meta\b[^>]*\bhttp-equiv\s*=\s*["'']?refresh\b')),
cut AS (SELECT url, t, regexp_extract(url, '(?s)^(.*?://[^/?#]*)', 1) AS origin, regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS base, regexp_extract(t, '(?s)^[^?#]*') AS p, regexp_extract(t, '(?s)^[^?#]*(\?[^#]*)', 1) AS q FROM named),
whole AS (SELECT *, CASE WHEN p LIKE '/%' THEN p ELSE '/' || ltrim(regexp_extract(base, '(?s)^.*/'), '/') || p END AS long FROM cut),
plain AS (SELECT *, list_reduce(string_split(long, '/') || CASE WHEN regexp_matches(long, '(?s)/\.\.?$') THEN [''] ELSE [] END, lambda a, s: CASE s WHEN '..' THEN regexp_replace(a, '(?s)/[^/]*$', '') WHEN '.' THEN a ELSE a || '/' || s END) AS short FROM whole),
full_url AS (SELECT url, CASE WHEN regexp_matches(t, '^[A-Za-z][A-Za-z0-9+.-]*://') THEN t WHEN t LIKE '//%' THEN split_part(url, '://', 1) || ':' || t
  WHEN regexp_matches(t, '^[A-Za-z][A-Za-z0-9+.-]*:') OR p || q = '' THEN NULL WHEN p = '' THEN origin || base || q ELSE origin || short || q END AS target FROM plain),
pairs AS (SELECT regexp_extract(u, '(?s)^(.*?://[^/?#]*)?', 0).translate('ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') || regexp_replace(u, '(?s)^.*?://[^/?#]*', '') AS u, regexp_extract(v, '(?s)^(.*?://[^/?#]*)?', 0).translate('ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') || regexp_replace(v, '(?s)^.*?://[^/?#]*', '') AS v
  FROM (SELECT regexp_replace(url, '(?s)#.*$', '') AS u, regexp_replace(target, '(?s)#.*$', '') AS v FROM full_url)),
edges AS (SELECT u, v FROM pairs WHERE v <> u UNION SELECT v, u FROM pairs WHERE v <> u),
reach AS (SELECT u AS node, v AS other FROM edges UNION SELECT r.node, e.v FROM reach r JOIN edges e ON r.other = e.u),
urls AS (SELECT regexp_extract(u, '(?s)^(.*?://[^/?#]*)?', 0).translate('ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') || regexp_replace(u, '(?s)^.*?://[^/?#]*', '') AS node, url FROM (SELECT url, regexp_replace(url, '(?s)#.*$', '') AS u FROM pages) UNION SELECT other, other FROM reach),
parsed AS (SELECT DISTINCT node, url, translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path FROM urls),
best AS (SELECT p.url, p.node, p.host, p.path, (SELECT max(struct_pack(size := length(r.host || r.path), action := r.action, rule := r.host || r.path)) FROM rules r WHERE (p.host = r.host OR ends_with(p.host, '.' || r.host)) AND starts_with(p.path, r.path)) AS own FROM parsed p),
shared AS (SELECT r.node, CASE WHEN bool_or(b.own.action = 'allow') THEN 'allow' WHEN bool_or(b.own.action = 'block') THEN 'block' END AS s FROM reach r JOIN best b ON b.node = r.other GROUP BY 1)
SELECT g.page_id, coalesce(b.host, '') AS host, coalesce(b.path, '') AS path, b.own.rule AS rule, coalesce(b.own.action, s.s, 'allow') AS verdict,
  CASE WHEN b.own IS NOT NULL THEN 'rule' WHEN s.s IS NOT NULL THEN 'alias' ELSE 'default' END AS via
FROM pages g LEFT JOIN best b ON b.url = g.url LEFT JOIN shared s ON s.node = b.node""",
    "op3_jaccard_components": r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
shingles AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) END) AS s FROM words),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY 1),
common AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
links AS (SELECT u, v FROM common JOIN sizes x ON x.doc_id = u JOIN sizes y ON y.doc_id = v WHERE 100 * c >= 90 * (x.n + y.n - c)),
reach AS (SELECT doc_id AS node, doc_id AS low FROM documents UNION SELECT v, low FROM reach JOIN links ON u = node AND low < v)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, (SELECT min(low) FROM reach WHERE node = d.doc_id) AS component_id
FROM documents d LEFT JOIN sizes USING (doc_id)""",
    "op9_fair_mix": r"""
WITH sized AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size, md5(coalesce(CAST(doc_id AS VARCHAR), text, '')) AS h FROM documents),
src AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS sid FROM sized GROUP BY source),
caps AS (SELECT *, [5.0, 2.0, 1.0][(sid - 1) % 3 + 1]::DOUBLE AS w, source_size * 2::DOUBLE AS cap, sum(source_size) OVER () AS total FROM src),
levels AS (SELECT *, (1.5::DOUBLE * total - coalesce(sum(cap) OVER (ORDER BY cap / w, sid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(w) OVER (ORDER BY cap / w, sid ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lvl FROM caps),
target AS (SELECT source, sid, source_size, total, CASE WHEN lvl * w >= cap THEN cap ELSE w * (SELECT arg_min(lvl, cap / w + sid * 1e-9) FROM levels WHERE lvl * w < cap) END AS target FROM levels),
runs AS (SELECT d.doc_id, d.size, d.h, t.*, sum(d.size) OVER (PARTITION BY t.sid ORDER BY h, d.doc_id, d.size ROWS UNBOUNDED PRECEDING) AS run FROM sized d JOIN target t ON d.source IS NOT DISTINCT FROM t.source),
items AS (SELECT doc_id, size, sid, h, (run + source_size * j) / target::DOUBLE AS t, total FROM runs, (VALUES (0), (1)) c(j) WHERE size > 0 AND target > 0),
ranked AS (SELECT *, sum(size) OVER (ORDER BY t, sid ROWS UNBOUNDED PRECEDING) AS upto FROM items),
taken AS (SELECT doc_id, sum(size) AS taken FROM ranked WHERE upto <= floor(1.5 * total) GROUP BY doc_id)
SELECT r.doc_id, CAST(r.size AS BIGINT) AS size, r.source_size, r.target, CAST(coalesce(taken, 0) AS BIGINT) AS taken FROM runs r LEFT JOIN taken USING (doc_id)""",
}
