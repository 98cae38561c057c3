"""The registered queries of the corpus operators, and their SQL where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut, scratch_path, table
from . import htmltext, linededup, mixing, pieces, quality, secrets, shingles, vectors, warc

#: Where the public tokenizer files are; a parameter of the operators.
MODEL = "/opt/tokenizers/piece_bpe_32k.model"


def op1_quality_compression(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score_documents(docs, quality.fit_quality(docs, table(spark, sf_dir, "labels")))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.drop_repeated_lines(table(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_removed", "text")


def op3_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    whole = rows.where(vectors.finite(F.col("embedding")) & F.col("vec_id").isNotNull()).select(
        "vec_id", F.transform("embedding", lambda x: F.floor(F.lit(256.0) * x.cast("double"))).alias("vec")
    )
    return vectors.top_k(whole.where("vec_id % 50 = 0"), whole)


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    # sizes first: texts are read once and don't travel
    sized = cut(docs.select("doc_id", "source", mixing.word_count(F.coalesce("text", F.lit(""))).alias("_words")), "sizes")
    return mixing.mix(sized, size=F.col("_words")).select("doc_id", "size", "source_size", "target", "taken")


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "warc")
    warc.write_warc(table(spark, sf_dir, "pages"), path)
    return warc.page_rows(warc.assemble(warc.read_warc(spark, path, with_payload=False)))


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmltext.extract_pages(table(spark, sf_dir, "pages"))


def op7_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encode_column(table(spark, sf_dir, "documents").select("doc_id", "text"), MODEL)


def op8_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    ledger = cut(secrets.extend_ledger(docs), "ledger")
    return secrets.digest(secrets.locate(docs, ledger))


def op9_near_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_links(table(spark, sf_dir, "embeddings"))


def op10_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingles.near_documents(table(spark, sf_dir, "documents"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_quality_compression, op2_line_dedup, op3_exact_topk, op4_mixing, op5_warc, op6_html_text, op7_sentencepiece, op8_secrets,
        op9_near_vectors, op10_shingle_join,
    )
}

_GOOD = "embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0"

def _spans_sql() -> str:
    parts = []
    for i, (kind, pattern, group, least) in enumerate(secrets.RULES):
        p = "'" + pattern.replace("'", "''") + "'"
        parts.append(
            f"SELECT doc_id, '{kind}' AS kind, {i} AS pos, s, s + length(m[k]) AS e FROM ("
            f"SELECT doc_id, m, k, CAST(list_sum(list_transform(g[1:k], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:k-1], lambda x: length(x))), 0) AS BIGINT) AS s FROM ("
            f"SELECT doc_id, m, g, unnest(range(1, len(m) + 1)) AS k FROM ("
            f"SELECT doc_id, regexp_extract_all(t, {p}) AS m, string_split_regex(t, {p}) AS g FROM d))) "
            f"WHERE length(regexp_extract(m[k], {p}, {group})) >= {least}"
        )
    return " UNION ALL ".join(parts)


ORACLES = {
    "op3_exact_topk": f"""
WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * CAST(x AS DOUBLE))) AS v FROM embeddings WHERE {_GOOD})
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM (
  SELECT q.vec_id AS query_id, d.vec_id AS vec_id, CAST(list_dot_product(q.v, d.v) AS BIGINT) AS score,
         row_number() OVER (PARTITION BY q.vec_id ORDER BY list_dot_product(q.v, d.v) DESC, d.vec_id) AS rank
  FROM e q JOIN e d ON q.vec_id <> d.vec_id WHERE q.vec_id % 50 = 0)
WHERE rank <= 5""",
    "op4_mixing": r"""
WITH RECURSIVE d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
                  md5('7:' || coalesce(CAST(doc_id AS VARCHAR), 'null')) AS o FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS ss, [5.0, 2.0, 1.0][CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 AS BIGINT) + 1] AS w FROM d GROUP BY source),
rounds AS (
  SELECT 0 AS n, list({'source': source, 'ss': ss, 'w': CAST(w AS DOUBLE), 'fixed': false}) AS xs, CAST(sum(ss) AS DOUBLE) AS total FROM s
  UNION ALL
  SELECT n + 1, list_transform(xs, lambda x: {'source': x.source, 'ss': x.ss, 'w': x.w, 'fixed': x.fixed OR
    (total - coalesce(list_sum(list_transform(list_filter(xs, lambda y: y.fixed), lambda y: 3.0 * y.ss)), 0)) * x.w
     / list_sum(list_transform(list_filter(xs, lambda y: NOT y.fixed), lambda y: y.w)) > 3.0 * x.ss}), total
  FROM rounds WHERE n < 30),
t AS (SELECT x.source AS source, CASE WHEN x.fixed THEN CAST(3.0 * x.ss AS DOUBLE) ELSE
    (total - coalesce(list_sum(list_transform(list_filter(xs, lambda y: y.fixed), lambda y: CAST(3.0 * y.ss AS DOUBLE))), 0)) * x.w
     / list_sum(list_transform(list_filter(xs, lambda y: NOT y.fixed), lambda y: y.w)) END AS target, x.ss AS ss
  FROM (SELECT total, xs, unnest(xs) AS x FROM rounds WHERE n = 30)),
p AS (SELECT d.doc_id, d.size, t.ss AS source_size, t.target, CAST(floor(t.target + 0.5) AS BIGINT) AS goal,
        CAST(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.o, d.doc_id, d.size ROWS UNBOUNDED PRECEDING) AS BIGINT) - d.size AS before
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       CAST(CASE WHEN source_size = 0 THEN 0 ELSE (goal // source_size) * size + greatest(0, least(size, goal % source_size - before)) END AS BIGINT) AS taken
FROM p""",
    "op5_warc": """
WITH p AS (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT payload_digest, min(page_id) AS first FROM p WHERE payload_bytes >= 100 GROUP BY payload_digest)
SELECT p.page_id, payload_bytes, p.payload_digest, CASE WHEN first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN first <> page_id THEN first END AS refers_to
FROM p LEFT JOIN f ON p.payload_digest = f.payload_digest""",
    "op8_secrets": f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
a AS ({_spans_sql()}),
j AS (SELECT doc_id, count(*) FILTER (kind = 'assign') AS n_assign, count(*) FILTER (kind = 'access') AS n_access, count(*) FILTER (kind = 'hex') AS n_hex,
        string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, pos) AS spans FROM a GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex,
       sha256(coalesce(spans, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM d LEFT JOIN j ON d.doc_id = j.doc_id""",
    "op9_near_vectors": f"""
WITH RECURSIVE e AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings
  WHERE {_GOOD} AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM e a JOIN e b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.v, b.v) >= 0.95),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, least(a, min(b)) AS c FROM r GROUP BY a), n AS (SELECT a, count(*) AS n FROM l GROUP BY a)
SELECT x.vec_id, coalesce(n.n, 0) AS n_links, coalesce(c.c, x.vec_id) AS component_id, coalesce(c.c, x.vec_id) = x.vec_id AS kept
FROM embeddings x LEFT JOIN c ON c.a = x.vec_id LEFT JOIN n ON n.a = x.vec_id""",
    "op10_shingle_join": r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
g AS (SELECT DISTINCT doc_id, sh FROM (SELECT doc_id, unnest(CASE WHEN len(ws) >= 5 THEN list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i+4], ' '))
        WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS sh FROM w)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
m AS (SELECT sh FROM g GROUP BY sh HAVING count(*) > 1),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM (SELECT g.* FROM g JOIN m USING (sh)) a JOIN g b ON a.sh = b.sh AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM i JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 80 * (x.n + y.n - k)),
r AS (SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(least(w.doc_id, (SELECT min(b) FROM r WHERE r.a = w.doc_id)), w.doc_id) AS component_id
FROM w LEFT JOIN n ON n.doc_id = w.doc_id""",
}
