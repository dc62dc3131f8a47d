"""Queries of the document operators, with production parameters, over their whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronoagg.llm import decontaminate, fingerprint, jaccard, line_dedup, mixing, pii, quality, token_counts, token_files, toxicity


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from chronoagg import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    files = token_files.write_token_files(table(spark, sf_dir, "documents"), tokenizer_path())
    return token_files.read_token_digests(spark, files)


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_report(table(spark, sf_dir, "documents"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.attribute_tokens(table(spark, sf_dir, "documents"), tokenizer_path())


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.jaccard_components(table(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_report(table(spark, sf_dir, "documents"))


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.pii_report(table(spark, sf_dir, "documents"))


def op10_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.fingerprint_report(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_token_files, op2_mixing, op3_token_counts, op4_decontamination, op5_jaccard_join, op6_toxicity, op7_quality, op8_line_dedup, op9_pii, op10_fingerprints)}

SQL: dict[str, str] = {}

SQL["op2_mixing"] = r"""
WITH d AS (
  SELECT doc_id, text, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         [5, 2, 1][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS w
  FROM d GROUP BY source
), c AS (SELECT *, 2 * source_size AS cap, sum(source_size) OVER () * 1.5::DOUBLE AS total FROM s),
-- one candidate level per source: sources that fill up earlier are capped, the rest share by weight
l AS (
  SELECT a.source, a.cap, a.w, (a.total - coalesce(sum(b.cap) FILTER (WHERE b.cap * a.w < a.cap * b.w OR (b.cap * a.w = a.cap * b.w AND b.source < a.source)), 0))::DOUBLE AS room,
         sum(b.w) FILTER (WHERE NOT (b.cap * a.w < a.cap * b.w OR (b.cap * a.w = a.cap * b.w AND b.source < a.source)))::DOUBLE AS open
  FROM c a CROSS JOIN c b GROUP BY a.source, a.cap, a.w, a.total
), lv AS (SELECT room, open FROM l WHERE w * room <= cap * open ORDER BY cap / w, source LIMIT 1),
t AS (
  SELECT c.source, c.source_size,
         CASE WHEN c.cap * lv.open < c.w * lv.room THEN c.cap::DOUBLE ELSE c.w * lv.room / lv.open END AS target
  FROM c CROSS JOIN lv
), r AS (
  SELECT d.doc_id, d.size, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0 END AS rate,
         ('0x' || substr(md5(coalesce(d.doc_id::VARCHAR, 'null') || '|0|' || md5(coalesce(d.text, ''))), 1, 8))::BIGINT / 4294967296.0::DOUBLE AS draw
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size::BIGINT AS size, source_size, target,
       (size * (floor(rate) + CASE WHEN draw < rate - floor(rate) THEN 1 ELSE 0 END))::BIGINT AS taken,
       (floor(rate) + CASE WHEN draw < rate - floor(rate) THEN 1 ELSE 0 END)::BIGINT AS copies
FROM r
"""

SQL["op4_decontamination"] = r"""
WITH t AS (
  SELECT 'd' AS kind, doc_id AS id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
  UNION ALL
  SELECT 'b', item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') FROM benchmark
), items AS (
  SELECT id, w, least(10, len(w)) AS n FROM t WHERE kind = 'b' AND len(w) > 0
), wins AS (
  SELECT id, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM (SELECT id, n, w, unnest(range(1, (len(w) - n + 2)::BIGINT)) AS i FROM items)
), sizes AS (SELECT DISTINCT n FROM items),
docs AS (SELECT id, w FROM t WHERE kind = 'd'),
dw AS (
  SELECT id, n, i, array_to_string(w[i:i + n - 1], ' ') AS g
  FROM (SELECT id, w, n, unnest(range(1, greatest(len(w) - n + 2, 1)::BIGINT)) AS i FROM docs CROSS JOIN sizes)
), hits AS (SELECT dw.id, dw.i, dw.n, wins.id AS item FROM dw JOIN wins ON dw.g = wins.g AND dw.n = wins.n),
words AS (SELECT id, count(DISTINCT p) AS n_hit FROM (SELECT id, unnest(range(i, i + n)) AS p FROM hits) GROUP BY id),
named AS (SELECT id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item::VARCHAR, ',' ORDER BY item::VARCHAR) AS names FROM hits GROUP BY id)
SELECT docs.id AS doc_id, len(docs.w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(names, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM docs LEFT JOIN words USING (id) LEFT JOIN named USING (id)
"""

SQL["op5_jaccard_join"] = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), g AS (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + 3], ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 2, 2)::BIGINT)) AS i FROM w WHERE len(w) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
o AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM g a JOIN g b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM o JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * shared >= 85 * (x.n + y.n - shared)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS s, doc_id AS d FROM documents UNION SELECT r.s, e.b FROM r JOIN e ON e.a = r.d)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id JOIN (SELECT s, min(d) AS component_id FROM r GROUP BY s) c ON c.s = d.doc_id
"""

SQL["op8_line_dedup"] = r"""
WITH RECURSIVE l AS (
  SELECT doc_id, generate_subscripts(x, 1) - 1 AS i, regexp_extract_all(unnest(x), '[^\x20\x09-\x0D]+') AS w FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS x FROM documents)
), k AS (SELECT row_number() OVER (ORDER BY doc_id, i) AS r, doc_id, i, w FROM l WHERE len(w) > 0),
g AS (SELECT DISTINCT r, array_to_string(w[j:j + 4], ' ') AS g FROM (SELECT r, w, unnest(range(1, greatest(len(w) - 3, 2)::BIGINT)) AS j FROM k)),
c AS (SELECT r, string_agg(g, '|' ORDER BY g) AS c, count(*) AS n FROM g GROUP BY r),
u AS (SELECT c, min(r) AS r, any_value(n) AS n FROM c GROUP BY c),
ug AS (SELECT g.r, g.g FROM g SEMI JOIN u ON u.r = g.r),
o AS (SELECT a.r AS a, b.r AS b, count(*) AS m FROM ug a JOIN ug b ON a.g = b.g AND a.r < b.r GROUP BY 1, 2),
e AS (SELECT a, b FROM o JOIN u x ON x.r = a JOIN u y ON y.r = b WHERE 100 * m >= 80 * (x.n + y.n - m)),
e2 AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
z AS (SELECT r AS s, r AS d FROM u UNION SELECT z.s, e2.b FROM z JOIN e2 ON e2.a = z.d),
f AS (SELECT s, min(d) AS first FROM z GROUP BY s),
gone AS (SELECT k.doc_id, k.i FROM k JOIN c ON c.r = k.r JOIN u ON u.c = c.c JOIN f ON f.s = u.r WHERE k.r <> f.first)
SELECT d.doc_id, (SELECT count(*) FROM k WHERE k.doc_id = d.doc_id) AS n_lines, coalesce(x.n, 0) AS n_removed, coalesce(x.removed, '') AS removed
FROM documents d LEFT JOIN (SELECT doc_id, count(*) AS n, string_agg(i::VARCHAR, ',' ORDER BY i) AS removed FROM gone GROUP BY doc_id) x ON x.doc_id = d.doc_id
"""
