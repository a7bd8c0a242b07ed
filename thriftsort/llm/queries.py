"""The corpus operators as queries on the given tables, with SQL where it can express them."""

from __future__ import annotations

import string

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from thriftsort.llm import bpe_codec, cap_filters, gif_frames, jaccard_join, langid, maxent_lm, packing, substring_dedup, url_trust
from thriftsort.llm.common import table

RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def tokenizer_path(name: str) -> str:
    from thriftsort import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from thriftsort.llm import pii

    return pii.find(table(spark, sf_dir, "documents")).select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans")


def op2_cap_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cap_filters.link(table(spark, sf_dir, "embeddings"))


def op3_vector_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = packing.pieces(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))
    # As few sequences as can be: documents aren't limited, but weigh in the choice.
    return packing.pack(parts, max_docs=packing.CAPACITY)


def op4_gif_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gif_frames.media_columns(table(spark, sf_dir, "documents"))


def op5_url_trust(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_trust.judge(table(spark, sf_dir, "pages"), RULES)


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return langid.identify(docs, langid.train(docs))


def op7_maxent_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maxent_lm.score(table(spark, sf_dir, "documents"))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.dedup(table(spark, sf_dir, "documents"))


def op9_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_codec.encode_documents(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_personal_data, op2_cap_filters, op3_vector_packing, op4_gif_frames, op5_url_trust, op6_language, op7_maxent_lm, op8_substring_dedup, op9_bpe_codec, op10_jaccard_join, pipeline)}

_REACH = """
reach(node, other) AS (
  SELECT id, id FROM nodes
  UNION
  SELECT r.node, e.v FROM reach r JOIN edges e ON e.u = r.other
)"""

_UPPER, _LOWER = string.ascii_uppercase, string.ascii_lowercase
_BY_LENGTH = sorted(RULES, key=lambda r: -len(r[1] + r[2]))
_FITS = [f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN" for _, h, p in _BY_LENGTH]
_RULE = " ".join(f"{fits} '{h + p}'" for fits, (_, h, p) in zip(_FITS, _BY_LENGTH, strict=True))
_RULED = " ".join(f"{fits} '{v}'" for fits, (v, _, _) in zip(_FITS, _BY_LENGTH, strict=True))
_LINK = url_trust.LINK.replace("'", "''")

SQL = {
    # The mass of a walk is the sum of what arrives after 0, 1, ... steps; after 200 at most 0.85^200 of it is left.
    "op5_url_trust": rf"""
WITH RECURSIVE cut AS (
  SELECT page_id, html, CASE WHEN position('://' IN coalesce(url, '')) > 0 THEN substr(url, position('://' IN url) + 3) ELSE '' END AS rest FROM pages
), split AS (
  SELECT page_id, html, translate(regexp_extract(rest, '^[^/?#]*'), '{_UPPER}', '{_LOWER}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut
), placed AS (
  SELECT *, CASE {_RULE} END AS rule, CASE {_RULED} END AS ruled FROM split
), targets AS (
  SELECT host AS source, translate(unnest(regexp_extract_all(html, '{_LINK}', 1)), '{_UPPER}', '{_LOWER}') AS target FROM placed
), links AS (
  SELECT source, target, count(*) AS n FROM targets WHERE source <> target AND source <> '' AND target <> '' GROUP BY ALL
), steps AS (
  SELECT 'allow' AS way, source AS a, target AS b, n / sum(n) OVER (PARTITION BY source) AS share FROM links
  UNION ALL
  SELECT 'block', target, source, n / sum(n) OVER (PARTITION BY target) FROM links
), seeds AS (
  SELECT way, host, count(*) FILTER (ruled = way) / count(*) AS mass FROM placed, (VALUES ('allow'), ('block')) AS w(way) WHERE host <> '' GROUP BY ALL
), walk(k, way, host, mass) AS (
  SELECT 0, way, host, mass * (1 - 0.85::DOUBLE) FROM seeds WHERE mass > 0
  UNION ALL
  SELECT k + 1, w.way, s.b, sum(w.mass * s.share * 0.85::DOUBLE) FROM walk w JOIN steps s ON s.way = w.way AND s.a = w.host WHERE k < 200 GROUP BY ALL
), hosts AS (
  SELECT host, coalesce(sum(mass) FILTER (way = 'allow'), 0) AS trust, coalesce(sum(mass) FILTER (way = 'block'), 0) AS distrust FROM walk GROUP BY host
)
SELECT p.page_id, p.host, p.path, p.rule, coalesce(p.ruled, CASE WHEN h.distrust > 0.5 * (h.trust + h.distrust) THEN 'block' ELSE 'allow' END) AS verdict,
  round(coalesce(h.trust, 0.0::DOUBLE), 6) AS trust, round(coalesce(h.distrust, 0.0::DOUBLE), 6) AS distrust
FROM placed p LEFT JOIN hosts h ON h.host = p.host""",
    "op2_cap_filters": f"""
WITH RECURSIVE vecs AS (
  SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings
), good AS (
  SELECT * FROM vecs WHERE v IS NOT NULL AND len([x for x in v if x IS NULL OR NOT isfinite(x)]) = 0 AND len([x for x in v if x <> 0]) > 0
), nodes AS (SELECT id FROM vecs),
edges AS (
  SELECT a.id AS u, b.id AS v FROM good a JOIN good b ON a.id <> b.id AND len(a.v) = len(b.v)
  WHERE list_cosine_similarity(a.v, b.v) >= 0.95
), {_REACH}, comp AS (SELECT node, min(other) AS component_id FROM reach GROUP BY node),
degree AS (SELECT u, count(*) AS n FROM edges GROUP BY u)
SELECT c.node AS vec_id, CAST(coalesce(d.n, 0) AS BIGINT) AS n_links, c.component_id, c.node = c.component_id AS kept
FROM comp c LEFT JOIN degree d ON d.u = c.node""",
    "op8_substring_dedup": r"""
WITH words AS (
  SELECT doc_id, [x for x in string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+') if x <> ''] AS w FROM documents
), flat AS (
  SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS p FROM words
), wins AS (
  SELECT doc_id, p, array_to_string(list(word) OVER (PARTITION BY doc_id ORDER BY p ROWS BETWEEN CURRENT ROW AND 19 FOLLOWING), ' ') AS s,
         count(*) OVER (PARTITION BY doc_id ORDER BY p ROWS BETWEEN CURRENT ROW AND 19 FOLLOWING) AS n
  FROM flat
), judged AS (
  SELECT doc_id, p, row_number() OVER (PARTITION BY s ORDER BY doc_id, p) > 1 AS later FROM wins WHERE n = 20
), covered AS (
  SELECT f.doc_id, f.p, f.word, coalesce(bool_or(j.later) OVER (PARTITION BY f.doc_id ORDER BY f.p ROWS BETWEEN 19 PRECEDING AND CURRENT ROW), false) AS gone
  FROM flat f LEFT JOIN judged j ON j.doc_id = f.doc_id AND j.p = f.p
), kept AS (
  SELECT doc_id, count(*) FILTER (gone) AS n_removed, string_agg(word, ' ' ORDER BY p) FILTER (NOT gone) AS k FROM covered GROUP BY doc_id
)
SELECT w.doc_id, CAST(len(w.w) AS BIGINT) AS n_words, CAST(coalesce(k.n_removed, 0) AS BIGINT) AS n_removed, sha256(coalesce(k.k, '')) AS kept_sha256
FROM words w LEFT JOIN kept k ON k.doc_id = w.doc_id""",
    "op10_jaccard_join": rf"""
WITH RECURSIVE words AS (
  SELECT doc_id AS id, [x for x in string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+') if x <> ''] AS w FROM documents
), sets AS (
  SELECT id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct([w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] for i in range(1, len(w) - 1)]) END AS s FROM words
), nodes AS (SELECT id FROM sets),
flat AS (SELECT id, len(s) AS n, unnest(s) AS g FROM sets),
common AS (SELECT a.id AS u, b.id AS v, a.n AS nu, b.n AS nv, count(*) AS k FROM flat a JOIN flat b ON a.g = b.g AND a.id <> b.id AND 10 * least(a.n, b.n) >= 9 * greatest(a.n, b.n) GROUP BY ALL),
edges AS (SELECT u, v FROM common WHERE 100 * k >= 90 * (nu + nv - k)), {_REACH}
SELECT r.node AS doc_id, CAST(any_value(len(s.s)) AS BIGINT) AS n_shingles, min(r.other) AS component_id FROM reach r JOIN sets s ON s.id = r.node GROUP BY r.node""",
}
