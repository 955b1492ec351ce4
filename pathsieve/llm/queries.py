"""The queries that apply each training-data operator to its whole table, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import remainder, table


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import url_filter

    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    model = url_filter.fit(url_filter.labelled_by_rules(pages))
    return url_filter.judge(pages, model).select("page_id", "host", "path", "rule", "verdict", "score")


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import toxicity

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.fit(toxicity.training_sample(docs, table(spark, sf_dir, "labels")))
    return toxicity.score(docs, model).select(
        "doc_id", (remainder(F.col("doc_id"), 3) == 1).alias("held_out"), "score", F.when(F.col("score") >= 0.7, 1).otherwise(0).cast("int").alias("predicted"), "hits"
    )


def op3_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import media

    return media.round_trip(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op4_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import embedding_dedup

    return embedding_dedup.near_duplicates(table(spark, sf_dir, "embeddings"))


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import warc

    return warc.round_trip(table(spark, sf_dir, "pages"))


def op6_katz(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import katz

    out = katz.score(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.withColumns({c: F.round(c, 8) for c in ("base_score", "score")})  # alike in every engine, whatever the order of sums


def op7_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import dac, tokens

    return dac.round_trip(table(spark, sf_dir, "documents").select("doc_id", "text"), tokens.word_bpe())


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import packing, tokens

    return packing.pack(table(spark, sf_dir, "documents").select("doc_id", "text"), tokens.word_bpe())


def op9_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import minhash_dedup

    return minhash_dedup.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))


OP5_SQL = r"""
WITH p AS (SELECT page_id, coalesce(html, '') AS b FROM pages),
q AS (SELECT page_id, octet_length(encode(b))::BIGINT AS payload_bytes, sha1(b) AS h FROM p),
g AS (SELECT *, max(page_id) OVER (PARTITION BY h, payload_bytes) AS lead FROM q)
SELECT page_id, payload_bytes,
  array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
    1 + CAST((('0x' || substr(h, 1 + 5 * CAST(i // 4 AS INT), 5))::BIGINT >> CAST(15 - 5 * (i % 4) AS INT)) & 31 AS INT), 1)), '') AS payload_digest,
  CASE WHEN page_id = lead THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN page_id <> lead THEN lead END AS refers_to
FROM g
"""


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from . import mixing

    sized = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    mixed = mixing.mix(sized, columns=["doc_id"])
    return mixed.select("row.doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


OP4_SQL = r"""
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
ok AS (SELECT * FROM (SELECT vec_id, label, e, sqrt(list_sum(list_transform(e, lambda x: x * x))) AS norm FROM v
       WHERE vec_id IS NOT NULL AND label IS NOT NULL AND e IS NOT NULL AND len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0) WHERE norm > 0),
links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM ok a JOIN ok b ON a.label = b.label AND len(a.e) = len(b.e) AND a.vec_id <> b.vec_id
          WHERE list_inner_product(a.e, b.e) / (a.norm * b.norm) >= 0.93),
reach AS (SELECT vec_id AS node, vec_id AS got FROM ok UNION SELECT r.node, l.b FROM reach r JOIN links l ON r.got = l.a),
part AS (SELECT node, min(got) AS component FROM reach GROUP BY node),
n AS (SELECT a, count(*) AS n FROM links GROUP BY a)
SELECT vec_id, coalesce(n, 0) AS n_links, coalesce(component, vec_id) AS component_id, coalesce(vec_id = coalesce(component, vec_id), true) AS kept
FROM embeddings LEFT JOIN n ON vec_id = n.a LEFT JOIN part ON vec_id = node
"""

OP6_SQL = r"""
WITH bits AS (SELECT i, CAST(i AS UBIGINT) AS t0 FROM range(256) r(i)),
crc_table AS (SELECT list(v ORDER BY i) AS tab FROM (SELECT i, list_reduce([t0] || list_transform(range(8), lambda k: CAST(k AS UBIGINT)), lambda x, k: CASE WHEN x & 1 = 1 THEN xor(x >> 1, 3988292384::UBIGINT) ELSE x >> 1 END) AS v FROM bits)),
d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text,
  xor(list_reduce([4294967295::UBIGINT] || list_transform(string_split(coalesce(CAST(doc_id AS VARCHAR), ''), ''), lambda ch: CAST(ascii(ch) AS UBIGINT)),
    lambda x, ch: xor(x >> 8, tab[CAST(xor(x, ch) & 255 AS BIGINT) + 1])), 4294967295::UBIGINT) % 5 = 1 AS held_out
  FROM documents, crc_table),
w AS (SELECT r, held_out, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') || [''] AS w FROM d),
-- contexts: the word before, with a mark that no word has at the start
t AS (SELECT r, held_out, unnest(w) AS w, unnest([' '] || w[:-2]) AS c FROM w),
u AS (SELECT w, count(*) AS n FROM t WHERE NOT held_out GROUP BY w),
b AS (SELECT c, w, count(*) AS n FROM t WHERE NOT held_out GROUP BY c, w),
often AS (SELECT level, list(coalesce(k, 0) ORDER BY x) AS n FROM (SELECT level, x FROM range(1, 7) a(x), (VALUES (1), (2)) l(level))
  LEFT JOIN (SELECT 1 AS level, n AS x, count(*) AS k FROM u WHERE n <= 6 GROUP BY n UNION ALL SELECT 2, n, count(*) FROM b WHERE n <= 6 GROUP BY n) USING (level, x) GROUP BY level),
tails AS (SELECT level, n, CASE WHEN n[1] > 0 THEN 6.0::DOUBLE * n[6] / n[1] ELSE 1.0 END AS tail FROM often),
good AS (SELECT level, x, CASE WHEN n[x] > 0 AND n[x + 1] > 0 AND tail < 1 THEN ((x + 1)::DOUBLE * n[x + 1] / (x * n[x]) - tail) / (1 - tail) END AS g, n[x] AS n FROM tails, range(1, 6) a(x)),
disc AS (SELECT level, x, n, CASE WHEN g > 0 AND g < 1 THEN g ELSE (x - 0.5::DOUBLE) / x END AS d FROM good UNION ALL SELECT level, 6, 0, 1.0::DOUBLE FROM (VALUES (1), (2)) l(level)),
total AS (SELECT coalesce(CAST((SELECT sum(n) FROM u) AS BIGINT), 0) AS tokens, (SELECT count(*) FROM u) AS kinds, (SELECT sum(x * n * (1 - d)) FROM disc WHERE level = 1 AND x <= 5) AS kept),
p1 AS (SELECT w, u.n, d * u.n / (tokens + CASE WHEN kept > 0 THEN 0 ELSE 1 END) AS p FROM u JOIN disc ON level = 1 AND x = least(u.n, 6), total),
unknown AS (SELECT CASE WHEN kept > 0 THEN kept ELSE 1 END / greatest(tokens + CASE WHEN kept > 0 THEN 0 ELSE 1 END, 1) AS p FROM total),
p2 AS (SELECT c, w, b.n, d * b.n AS m FROM b JOIN disc ON level = 2 AND x = least(b.n, 6)),
ctx AS (SELECT c, sum(p2.n) AS seen, fsum(m) AS m, fsum(p) AS lower FROM p2 JOIN p1 USING (w) GROUP BY c),
back AS (SELECT c, seen + CASE WHEN m >= seen * (1 - 1e-12::DOUBLE) THEN 1 ELSE 0 END AS divisor, m >= seen * (1 - 1e-12::DOUBLE) AS whole, m, lower FROM ctx),
each AS (SELECT r, coalesce(p1.n, 0) AS n1, CASE WHEN p2.n > 0 THEN p2.m / divisor ELSE coalesce((CASE WHEN whole THEN 1.0::DOUBLE / divisor ELSE 1 - back.m / divisor END) / greatest(1 - lower, 1e-15::DOUBLE), 1.0) * coalesce(p1.p, unknown.p) END AS p
  FROM t LEFT JOIN p1 ON t.w = p1.w LEFT JOIN p2 ON t.c = p2.c AND t.w = p2.w LEFT JOIN back ON t.c = back.c, unknown)
SELECT doc_id, held_out, n_tokens, n_known, tokens AS train_tokens, round(base, 8) AS base_score, round(score, 8) AS score
FROM d JOIN (SELECT r, count(*) AS n_tokens, count(*) FILTER (n1 > 0) AS n_known, fsum(log10((n1 + 0.5::DOUBLE) / (tokens + 0.5::DOUBLE * (kinds + 1)))) AS base, fsum(log10(p)) AS score FROM each, total GROUP BY r) USING (r), total
"""

OP9_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
c AS (SELECT text, min(doc_id) AS rep FROM d WHERE doc_id IS NOT NULL GROUP BY text),
w AS (SELECT rep, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM c),
s AS (SELECT rep, array_to_string(w[CAST(i AS BIGINT) : CAST(i + 4 AS BIGINT)], ' ') AS s, count(*) AS n
      FROM (SELECT rep, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0) GROUP BY ALL),
t AS (SELECT rep, sum(n) AS total FROM s GROUP BY rep),
common AS (SELECT a.rep AS a, b.rep AS b, sum(least(a.n, b.n)) AS meet FROM s a JOIN s b ON a.s = b.s AND a.rep < b.rep GROUP BY ALL),
links AS (SELECT a, b FROM common JOIN t x ON a = x.rep JOIN t y ON b = y.rep WHERE meet >= 0.8 * (x.total + y.total - meet)),
both_ways AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach AS (SELECT rep AS node, rep AS got FROM c UNION SELECT r.node, e.b FROM reach r JOIN both_ways e ON r.got = e.a),
part AS (SELECT node, min(got) AS component FROM reach GROUP BY node)
SELECT doc_id, rep AS class_id, component AS component_id, doc_id = component AS kept FROM d JOIN c USING (text) JOIN part ON rep = node WHERE doc_id IS NOT NULL
UNION ALL SELECT doc_id, doc_id, doc_id, true FROM d WHERE doc_id IS NULL
"""

OP10_SQL = r"""
WITH d AS (
  SELECT doc_id, source, md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS h,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
k AS (SELECT *, row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1 AS k FROM s),
w AS (SELECT *, CASE k % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM k),
l AS (
  SELECT *, (1.5::DOUBLE * CAST(sum(source_size) OVER () AS BIGINT)
             - CAST(coalesce(sum(2 * source_size) OVER before, 0) AS BIGINT))
            / CAST(sum(weight) OVER () - coalesce(sum(weight) OVER before, 0) AS BIGINT) AS level,
         (2 * source_size)::DOUBLE / weight AS cap_per
  FROM w
  WINDOW before AS (ORDER BY (2 * source_size)::DOUBLE / weight, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
water AS (SELECT arg_min(level, (cap_per, k)) AS water FROM l WHERE level * weight <= 2 * source_size),
t AS (SELECT source, source_size, least((2 * source_size)::DOUBLE, coalesce(water * weight, (2 * source_size)::DOUBLE)) AS target FROM l, water),
r AS (
  SELECT d.doc_id, d.size, t.source_size, t.target,
         CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0.0::DOUBLE END AS f,
         (('0x' || substr(md5('offset:' || coalesce(d.source, 'null source')), 1, 8))::BIGINT + 0.5::DOUBLE) / 4294967296.0::DOUBLE AS u,
         row_number() OVER (PARTITION BY d.source
           ORDER BY CAST(floor(log2((d.size + 1)::DOUBLE) * 8) AS INT), substr(h, 1, 2), h, d.size) AS rank
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       CAST(size * least(floor(u + rank * f) - floor(u + (rank - 1) * f), 2) AS BIGINT) AS taken
FROM r
"""


def queries() -> dict:
    return {
        "op1_url_filter": op1_url_filter,
        "op2_toxicity": op2_toxicity,
        "op3_media": op3_media,
        "op4_embedding_dedup": op4_embedding_dedup,
        "op5_warc": op5_warc,
        "op6_katz": op6_katz,
        "op7_token_files": op7_token_files,
        "op8_packing": op8_packing,
        "op9_minhash_dedup": op9_minhash_dedup,
        "op10_mixing": op10_mixing,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_embedding_dedup": OP4_SQL, "op5_warc": OP5_SQL, "op6_katz": OP6_SQL, "op9_minhash_dedup": OP9_SQL, "op10_mixing": OP10_SQL}
