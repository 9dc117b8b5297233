"""Queries of the training-data operators: thin uses of the operators with production parameters, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontam, embedding, html, jaccard, langid, materialise, mixing, quality, tokens, warc
from .common import WORD, Workspace


def table(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def op1_token_shards(spark: SparkSession, d: str) -> DataFrame:
    return materialise.written_order(table(spark, d, "documents"))


def op2_embedding_links(spark: SparkSession, d: str) -> DataFrame:
    return embedding.near_duplicates(table(spark, d, "embeddings"))


def op3_language_id(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents")
    found = langid.detect(docs.select("doc_id", "text"), langid.learn(docs))
    return found.select("doc_id", langid.held_out_column().alias("held_out"), "found.lang_pred", "found.score")


def op4_source_mix(spark: SparkSession, d: str) -> DataFrame:
    sized = table(spark, d, "documents").select("doc_id", "source", F.regexp_count(F.coalesce("text", F.lit("")), F.lit(WORD)).cast("long").alias("size"))
    mixed = mixing.mix(Workspace(spark, "sizes").save(sized, "documents"), size_col="size")
    return mixed.select("doc_id", "size", F.col("mix_source_size").alias("source_size"), F.col("mix_target").alias("target"), F.col("mix_taken").alias("taken"), F.col("mix_finish").alias("finish")).orderBy("finish", "doc_id").drop("finish")


def op5_shingle_join(spark: SparkSession, d: str) -> DataFrame:
    return jaccard.classes(table(spark, d, "documents"))


def op6_quality(spark: SparkSession, d: str) -> DataFrame:
    docs = table(spark, d, "documents")
    return quality.score(docs, quality.fit(docs, table(spark, d, "labels")))


def op7_main_text(spark: SparkSession, d: str) -> DataFrame:
    return html.extract(table(spark, d, "pages")).drop("n_template")


def op8_warc_round_trip(spark: SparkSession, d: str) -> DataFrame:
    return warc.round_trip(table(spark, d, "pages")).drop("url", "payload")


def op9_benchmark_leaks(spark: SparkSession, d: str) -> DataFrame:
    return decontam.leaks(table(spark, d, "documents").select("doc_id", "text"), table(spark, d, "benchmark"))


def op10_token_counts(spark: SparkSession, d: str) -> DataFrame:
    return tokens.count_tokens(table(spark, d, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, f in globals().items() if k.startswith("op") and k[2].isdigit()}


OP4_SQL = r"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
                  md5('mix' || coalesce(CAST(doc_id AS VARCHAR), '')) AS k FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::DOUBLE AS weight, 2.0::DOUBLE * source_size AS cap FROM s),
c AS (SELECT *, cap / weight AS r, 1.5::DOUBLE * (SELECT sum(source_size) FROM w) AS budget, (SELECT sum(weight) FROM w) AS all_w FROM w),
f AS (SELECT *, sum(cap) OVER u + r * (all_w - sum(weight) OVER u) <= budget AS sated FROM c WINDOW u AS (ORDER BY r, source NULLS LAST ROWS UNBOUNDED PRECEDING)),
t AS (SELECT source, source_size, CASE WHEN sated THEN cap ELSE weight * ((budget - (SELECT coalesce(sum(cap), 0) FROM f WHERE sated)) / (SELECT sum(weight) FROM f WHERE NOT sated)) END AS target FROM f),
o AS (SELECT d.doc_id, d.source, d.size, t.source_size, t.target, w.weight, coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS ahead
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source JOIN w ON d.source IS NOT DISTINCT FROM w.source),
p AS (SELECT doc_id, source, weight, size, ahead + e * source_size AS begin, unnest(range(0, size, 16)) AS f FROM o, range(0, 2) AS r(e)),
q AS (SELECT doc_id, least(16, size - f) AS words, CAST(begin + f + least(16, size - f) AS DOUBLE) / weight AS time, source, begin + f AS spot FROM p),
x AS (SELECT doc_id, words, coalesce(sum(words) OVER (ORDER BY time, source NULLS LAST, spot ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM q),
y AS (SELECT doc_id, sum(greatest(0, least(words, (SELECT floor(1.5::DOUBLE * sum(source_size)) FROM s) - before))) AS taken FROM x GROUP BY doc_id)
SELECT o.doc_id, o.size, o.source_size, o.target, CAST(coalesce(y.taken, 0) AS BIGINT) AS taken FROM o LEFT JOIN y ON o.doc_id = y.doc_id
"""

OP2_SQL = """
WITH RECURSIVE e AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
f AS (SELECT * FROM e WHERE label IS NOT NULL AND v IS NOT NULL AND len(list_filter(v, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(v, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM f a JOIN f b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.v, b.v) >= 0.93),
r(a, b) AS (SELECT vec_id, vec_id FROM e UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS m FROM r GROUP BY a),
n AS (SELECT a, count(*) AS n FROM l GROUP BY a)
SELECT e.vec_id, coalesce(n.n, 0) AS n_links, c.m AS component_id, e.vec_id = c.m AS kept FROM e JOIN c ON e.vec_id = c.a LEFT JOIN n ON e.vec_id = n.a
"""


OP5_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
g AS (SELECT DISTINCT doc_id, array_to_string(w[i : i + 4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM g x JOIN g y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON a = x.doc_id JOIN n y ON b = y.doc_id WHERE 100 * k >= 75 * (x.n + y.n - k)),
r(a, b) AS (SELECT doc_id, doc_id FROM w UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS m FROM r GROUP BY a)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, c.m AS component_id FROM w JOIN c ON w.doc_id = c.a LEFT JOIN n ON w.doc_id = n.doc_id
"""

OP8_SQL = """
WITH d AS (SELECT page_id, coalesce(html, '') AS h, upper(sha1(coalesce(html, ''))) AS x, max(page_id) OVER (PARTITION BY coalesce(html, '')) AS last FROM pages),
v AS (SELECT *, list_transform(range(0, 8), lambda k: CAST('0x' || substr(x, k * 5 + 1, 5) AS BIGINT)) AS parts FROM d)
SELECT page_id, CAST(strlen(h) AS BIGINT) AS payload_bytes,
       array_to_string(list_transform(parts, lambda b: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (b >> 15) % 32 + 1, 1) || substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (b >> 10) % 32 + 1, 1) || substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (b >> 5) % 32 + 1, 1) || substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', b % 32 + 1, 1)), '') AS payload_digest,
       CASE WHEN page_id = last THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> last THEN last END AS refers_to
FROM v
"""

OP9_SQL = r"""
WITH t AS (SELECT 'd' AS kind, doc_id AS id, text FROM documents UNION ALL SELECT 'b', item_id, text FROM benchmark),
w AS (SELECT kind, id, w, len(w) AS n FROM (SELECT kind, id, regexp_extract_all(lower(coalesce(text, '')), '[\p{L}\p{N}]+') AS w FROM t) WHERE len(w) > 0),
m AS (SELECT DISTINCT least(5, n) AS m FROM w WHERE kind = 'b'),
g AS (SELECT kind, id, n, m, i - 1 AS pos, array_to_string(w[i : i + m - 1], ' ') AS g FROM (SELECT w.*, m.m, unnest(range(1, n - m + 2)) AS i FROM w JOIN m ON n >= m AND (kind = 'd' OR m = least(5, n)))),
h AS (SELECT DISTINCT d.id AS doc_id, b.id AS item_id, b.n AS len, b.m, unnest(range(greatest(0, least(d.n - b.n, d.pos + b.m - b.n)), greatest(0, least(d.pos, d.n - b.n)) + 1)) AS start
      FROM (SELECT * FROM g WHERE kind = 'd') d JOIN (SELECT * FROM g WHERE kind = 'b') b ON d.g = b.g AND d.m = b.m),
x AS (SELECT h.doc_id, h.item_id, h.start, h.len, g.g, count(*) AS k FROM h JOIN g ON g.kind = 'd' AND g.id = h.doc_id AND g.m = h.m AND g.pos >= h.start AND g.pos <= h.start + least(h.len, g.n - h.start) - h.m GROUP BY ALL),
y AS (SELECT id AS item_id, g, count(*) AS k FROM g WHERE kind = 'b' GROUP BY ALL),
s AS (SELECT x.doc_id, x.item_id, x.start, x.len, sum(least(x.k, coalesce(y.k, 0))) AS common, sum(x.k) AS mine FROM x LEFT JOIN y ON x.item_id = y.item_id AND x.g = y.g GROUP BY ALL),
z AS (SELECT s.doc_id, s.item_id, s.start, s.len, CAST(common AS DOUBLE) / (mine + o.k - common) AS similarity FROM s JOIN (SELECT item_id, sum(k) AS k FROM y GROUP BY 1) o ON s.item_id = o.item_id),
r AS (SELECT *, row_number() OVER (PARTITION BY doc_id, item_id ORDER BY similarity DESC, start) AS r FROM z WHERE similarity >= 0.75)
SELECT r.doc_id, r.item_id, r.similarity, r.start AS start_word, CAST(least(r.len, d.n - r.start) AS INT) AS n_words FROM r JOIN w d ON d.kind = 'd' AND d.id = r.doc_id WHERE r = 1
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_embedding_links": OP2_SQL, "op4_source_mix": OP4_SQL, "op5_shingle_join": OP5_SQL, "op8_warc_round_trip": OP8_SQL, "op9_benchmark_leaks": OP9_SQL}
