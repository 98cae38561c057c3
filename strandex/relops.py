"""Relational operators around the methods: one SQL text for both engines where dialects agree, DataFrames else."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .fixtures import Fixtures
from .operators import analysis as an
from .operators import merge, search
from .operators import pagescores as ps
from .operators.copies import near_pairs
from .oracle import sql
from .session import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def views(spark: SparkSession, sf_dir: str) -> None:
    for t in TABLES:
        table(spark, sf_dir, t).createOrReplaceTempView(t)


def both(name: str, text: str) -> None:
    """A query whose SQL is the same in Spark and in DuckDB."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        views(spark, sf_dir)
        return spark.sql(text)

    QUERIES[name], ORACLES[name] = run, text


def frame(name: str, f: Callable[[Fixtures], DataFrame], oracle: str | None) -> None:
    QUERIES[name] = lambda spark, sf_dir: f(Fixtures(spark, sf_dir))
    if oracle is not None:
        ORACLES[name] = sql(oracle)


D = "CAST({} AS DOUBLE)".format

# --- scans and projections -------------------------------------------------------------------------------
both("long_docs", "SELECT doc_id, n_chars FROM documents WHERE n_chars > 5000")
both("lang_filter", "SELECT doc_id, lang FROM documents WHERE lang IN ('en', 'fr')")
both("like_search", "SELECT doc_id FROM documents WHERE text LIKE '% the %'")
both("null_scores", "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id WHERE l.quality IS NULL")
frame("host_filter", lambda x: x.table("pages").withColumn("host", F.expr("try_parse_url(url, 'HOST')")).where(F.col("host").endswith(".example.org")).select("page_id", "host"),
      "SELECT page_id, host FROM (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host FROM pages) WHERE host LIKE '%.example.org'")
frame("json_field", lambda x: x.table("events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")),
      "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
both("date_range", "SELECT o_orderkey FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01 00:00:00' AND o_orderdate < TIMESTAMP '1995-04-01 00:00:00'")
frame("doc_features", lambda x: ps.page_features(x.docs).select("doc_id", "symbols", "capitals", "distinct_words"), "SELECT doc_id, symbols, capitals, distinct_words FROM feat")
frame("url_parts", lambda x: x.table("pages").select(
    "page_id", F.expr("try_parse_url(url, 'PROTOCOL')").alias("scheme"), F.expr("try_parse_url(url, 'HOST')").alias("host"),
    F.regexp_extract("url", r"^[a-z]+://[^/?#]+([^?#]*)", 1).alias("path"), F.regexp_extract("url", r"\?([^#]*)", 1).alias("query")),
    r"SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path, regexp_extract(url, '\?([^#]*)', 1) AS query FROM pages")
frame("text_normalise", lambda x: x.table("documents").select("doc_id", F.md5(F.regexp_replace(F.lower("text"), r"[ \n\t]+", " ").cast("binary")).alias("digest")),
      r"SELECT doc_id, md5(regexp_replace(lower(text), '[ \n\t]+', ' ', 'g')) AS digest FROM documents")
frame("event_hour", lambda x: x.table("events").select("event_id", F.hour("ts").cast("long").alias("hour"), (F.dayofweek("ts") - 1).cast("long").alias("weekday")),
      "SELECT event_id, hour(ts) AS hour, dayofweek(ts) AS weekday FROM events")
frame("title_of_page", lambda x: an.clean_pages(x.table("pages")).select("page_id", "title"), "SELECT page_id, regexp_extract(html, '(?is)<title>(.*?)</title>', 1) AS title FROM pages")
frame("vector_norm", lambda x: x.table("embeddings").select("vec_id", F.round(F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, v: a + v.cast("double") * v.cast("double"))), 6).alias("norm")),
      "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda v: CAST(v AS DOUBLE) * CAST(v AS DOUBLE)))), 6) AS norm FROM embeddings")

# --- joins --------------------------------------------------------------------------------------------------
for kind in ("inner", "left", "full"):
    both(f"doc_labels_{kind}", f"SELECT d.doc_id AS doc_id, l.doc_id AS label_id, l.quality AS quality FROM documents d {kind.upper()} JOIN labels l ON l.doc_id = d.doc_id")
for hint in ("broadcast", "merge", "shuffle_hash"):
    frame(f"postings_terms_join_{hint}", lambda x, h=hint: x.index.postings.select("term", "docno").join(x.index.terms.where("df > 300").hint(h), "term").groupBy("term").agg(F.count("*").alias("n")),
          "SELECT term, df AS n FROM ts WHERE df > 300")
both("docs_with_term", "SELECT doc_id FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.toxic = 1)")
both("docs_without_scores", "SELECT doc_id FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")


def _stop(x: Fixtures) -> DataFrame:
    # the SQL side holds the same short list as values
    return x.spark.createDataFrame([(a, w) for a, ws in STOP.items() for w in ws], "lang string, term string")


#: A short stop list by language for the comparison; real lists come from stop_lists().
STOP = {"en": ["the", "and", "of", "to", "in"], "fr": ["de", "la", "le", "les"], "de": ["der", "die", "und"], "es": ["de", "la", "que"]}
frame("tokens_without_stopwords", lambda x: an.drop_stopwords(an.tokens(x.docs, "lang"), _stop(x)).select("docno", "pos", "term"),
      "SELECT docno, pos, term FROM tok WHERE (lang, term) NOT IN (VALUES " + ", ".join(f"('{a}', '{w}')" for a, ws in STOP.items() for w in ws) + ")")
frame("tokens_without_ml_stopwords", lambda x: an.drop_stopwords(an.tokens(x.docs, "lang"), an.stop_lists(x.spark)).groupBy("lang").agg(F.count("*").alias("n")), None)
both("order_part_incidence", "SELECT p_name, o_orderpriority, count(*) AS n FROM lineitem JOIN part ON p_partkey = l_partkey JOIN orders ON o_orderkey = l_orderkey GROUP BY p_name, o_orderpriority")
both("supplier_region", "SELECT r_name, count(*) AS n FROM supplier JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY r_name")
frame("pair_window_join", lambda x: (
    lambda p: p.alias("a").join(p.alias("b"), (F.col("a.docno") == F.col("b.docno")) & (F.abs(F.col("a.pos") - F.col("b.pos")) < 8) & (F.col("a.pos") != F.col("b.pos")) & (F.col("a.term") < F.col("b.term")))
    .groupBy(F.col("a.term").alias("a"), F.col("b.term").alias("b")).agg(F.count("*").alias("n")))(
        x.index.postings.join(search.bounded(x.hard.select("term").distinct()), "term").select("term", "docno", F.explode("positions").alias("pos"))),
    "SELECT a.term AS a, b.term AS b, count(*) AS n FROM (SELECT tok.* FROM tok WHERE term IN (SELECT term FROM hard)) a JOIN (SELECT tok.* FROM tok WHERE term IN (SELECT term FROM hard)) b ON a.docno = b.docno AND abs(a.pos - b.pos) < 8 AND a.pos <> b.pos AND a.term < b.term GROUP BY ALL")
frame("passage_containment", lambda x: x.relevant.select("qid", "doc_id"), "SELECT qid, doc_id FROM rel")
both("score_band_join", "SELECT band, count(*) AS n FROM (VALUES ('short', 0, 500), ('middle', 500, 3000), ('long', 3000, 1000000)) b(band, lo, hi) JOIN documents d ON d.n_chars >= lo AND d.n_chars < hi GROUP BY band")


def _versions(x: Fixtures) -> DataFrame:
    """As-of join by a union and one ordered window: the last error at or before each event."""
    e = x.table("events").select("ts", "event_id", F.lit(None).cast("long").alias("v"))
    v = x.table("events").where("event_type = 'error'").groupBy("ts").agg(F.max("event_id").alias("v")).select("ts", F.lit(None).cast("long").alias("event_id"), "v")
    w = Window.partitionBy("day").orderBy("ts", F.col("event_id").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    u = e.unionByName(v).withColumn("day", F.date_trunc("day", "ts"))  # bounded partitions: within a day, then the day's carry-in
    inside = u.withColumn("own", F.last("v", ignorenulls=True).over(w))
    ends = v.groupBy(F.date_trunc("day", "ts").alias("day")).agg(F.max_by("v", "ts").alias("end"))
    days = u.select("day").distinct().join(ends, "day", "left")
    carry = days.withColumn("carry", F.last("end", ignorenulls=True).over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1))).drop("end")  # a row for each day
    return inside.where("event_id is not null").join(F.broadcast(carry), "day").select("event_id", F.coalesce("own", "carry").alias("version"))


frame("event_asof_version", _versions, "SELECT e.event_id, v.event_id AS version FROM events e ASOF LEFT JOIN (SELECT ts, max(event_id) AS event_id FROM events WHERE event_type = 'error' GROUP BY ts) v ON e.ts >= v.ts")
frame("event_within_10min", lambda x: (
    lambda e: e.alias("a").join(e.alias("b"), (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 10 MINUTES"))))(
        x.table("events")).groupBy(F.col("a.event_type").alias("event_type")).agg(F.count("*").alias("n")),
    "SELECT a.event_type, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE GROUP BY 1")
both("grid_cross", "SELECT ta, aq, count(*) AS n FROM (VALUES (0.5), (0.75), (0.9)) a(ta) CROSS JOIN (VALUES (0.1), (0.25)) b(aq) CROSS JOIN region GROUP BY ta, aq")
frame("segment_topk_lateral", lambda x: search.top_k(x.segment_run("bm25", "local"), 3, ["qid", "seg"]).select("qid", "seg", "docno", "score"),
      "SELECT s.qid, s.seg, t.docno, t.score FROM (SELECT DISTINCT qid, seg FROM lbm) s, LATERAL (SELECT docno, score FROM lbm WHERE lbm.qid = s.qid AND lbm.seg = s.seg ORDER BY score DESC, docno LIMIT 3) t")

# --- aggregates -----------------------------------------------------------------------------------------------
frame("term_stats", lambda x: an.term_statistics(an.term_frequencies(an.tokens(x.docs))), "SELECT term, df, cf FROM ts")
frame("collection_stats", lambda x: an.collection_statistics(x.docs, an.document_lengths(an.tokens(x.docs))).withColumn("avgdl", F.round("avgdl", 6)), "SELECT n, c, round(avgdl, 6) AS avgdl FROM st")
frame("doc_lengths", lambda x: an.document_lengths(an.tokens(x.docs)), "SELECT docno, dl FROM len WHERE dl > 0")
frame("segment_term_stats", lambda x: x.seg_terms, "SELECT seg, term, df, cf FROM sts")
frame("vocab_exact", lambda x: an.tokens(x.docs).agg(F.countDistinct("term").alias("n")), "SELECT count(DISTINCT term) AS n FROM tok")
frame("vocab_hll", lambda x: an.tokens(x.docs).agg((F.abs(F.hll_sketch_estimate(F.hll_sketch_agg("term", F.lit(14))) / F.countDistinct("term") - 1) < 0.05).alias("close")), "SELECT true AS close")
frame("df_sketch", lambda x: an.tokens(x.docs).agg((F.abs(F.approx_count_distinct("term", 0.02) / F.countDistinct("term") - 1) < 0.1).alias("close")), "SELECT true AS close")
frame("tf_histogram", lambda x: x.index.postings.groupBy("tf").agg(F.count("*").alias("n")), "SELECT tf, count(*) AS n FROM post GROUP BY tf")
frame("df_histogram", lambda x: x.index.terms.groupBy("df").agg(F.count("*").alias("n")), "SELECT df, count(*) AS n FROM ts GROUP BY df")
frame("score_percentiles", lambda x: x.bm25(x.hard).groupBy("qid").agg(F.round(F.percentile("score", 0.5), 5).alias("median"), F.round(F.percentile("score", 0.9), 5).alias("p90")),
      "SELECT qid, round(quantile_cont(score, 0.5), 5) AS median, round(quantile_cont(score, 0.9), 5) AS p90 FROM bm GROUP BY qid")
both("label_rates_by_lang", f"SELECT lang, count(*) AS n, round(avg({D('quality')}), 6) AS quality, round(avg({D('toxic')}), 6) AS toxic FROM documents JOIN labels ON labels.doc_id = documents.doc_id GROUP BY lang")
for name, by in (("rollup", "ROLLUP (lang, source)"), ("cube", "CUBE (lang, source)"), ("grouping_sets", "GROUPING SETS ((lang), (source), ())")):
    both(f"quality_{name}", f"SELECT lang, source, count(*) AS n, CAST(sum(quality) AS BIGINT) AS good FROM documents JOIN labels ON labels.doc_id = documents.doc_id GROUP BY {by}")
frame("events_pivot", lambda x: x.table("events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).pivot("event_type", ["click", "error", "view"]).agg(F.count(F.lit(1))).na.fill(0),
      "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")


def _table2(x: Fixtures) -> DataFrame:
    from .operators import measures

    rows = None
    for name, run in (("global", x.run_global), ("fusion", x.run_fusion)):
        r = measures.precision_at(run, x.qrels, (5, 10), x.asked).select(F.lit(name).alias("run"), F.explode(F.array(F.struct(F.lit("p5").alias("m"), F.col("p5").alias("v")), F.struct(F.lit("p10").alias("m"), F.col("p10").alias("v")))).alias("e"))
        rows = r if rows is None else rows.unionByName(r)
    return rows.groupBy("run").pivot("e.m", ["p5", "p10"]).agg(F.round(F.avg("e.v"), 6))


frame("table2_pivot", _table2, "SELECT run, round(avg(p5), 6) AS p5, round(avg(p10), 6) AS p10 FROM (" + " UNION ALL ".join(
    f"SELECT '{n}' AS run, qid, sum(CASE WHEN rank <= 5 AND q.rel > 0 THEN 1 ELSE 0 END) / 5 AS p5, sum(CASE WHEN rank <= 10 AND q.rel > 0 THEN 1 ELSE 0 END) / 10 AS p10 FROM (SELECT DISTINCT qid FROM hard) LEFT JOIN {r} USING (qid) LEFT JOIN (SELECT qid, doc_id, rel FROM rel) q USING (qid, doc_id) GROUP BY qid" for n, r in (("global", "rg"), ("fusion", "rf"))) + ") GROUP BY run")
frame("mode_lang_by_source", lambda x: x.docs.groupBy("source", "lang").agg(F.count("*").alias("n")).withColumn("r", F.row_number().over(Window.partitionBy("source").orderBy(F.desc("n"), "lang"))).where("r = 1").select("source", "lang"),
      "SELECT source, lang FROM (SELECT source, lang, row_number() OVER (PARTITION BY source ORDER BY count(*) DESC, lang) AS r FROM documents GROUP BY source, lang) WHERE r = 1")
frame("max_by_longest", lambda x: x.table("documents").groupBy("lang").agg(F.max_by("doc_id", F.struct("n_chars", (-F.col("doc_id")).alias("k"))).alias("doc_id")),
      "SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS r FROM documents) WHERE r = 1")
frame("listagg_terms", lambda x: x.hard.groupBy("qid").agg(F.array_join(F.sort_array(F.collect_list("term")), " ").alias("terms")), "SELECT qid, string_agg(term, ' ' ORDER BY term) AS terms FROM hard GROUP BY qid")
frame("having_common_terms", lambda x: x.index.postings.groupBy("term").agg(F.count("*").alias("df")).where("df >= 200"), "SELECT term, df FROM ts WHERE df >= 200")
both("filter_clause_counts", "SELECT lang, count(*) AS n, count(*) FILTER (WHERE n_chars > 2000) AS long FROM documents GROUP BY lang")
both("pricing_summary", f"SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS sum_qty, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue, count(*) AS n FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02 00:00:00' GROUP BY l_returnflag, l_linestatus")
both("top_customers", "SELECT c_custkey, round(sum(o_totalprice), 2) AS total FROM customer JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey ORDER BY total DESC, c_custkey LIMIT 10")
both("region_revenue", "SELECT r_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY r_name")
both("part_of_order_pairs", "SELECT a.l_partkey AS a, b.l_partkey AS b, count(*) AS n FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY a.l_partkey, b.l_partkey HAVING count(*) > 1")

# --- windows ------------------------------------------------------------------------------------------------------
for fn in ("rank", "dense_rank", "row_number", "percent_rank", "cume_dist"):
    tie = ", doc_id" if fn == "row_number" else ""
    both(f"{fn}_docs", f"SELECT doc_id, {fn}() OVER (PARTITION BY source ORDER BY lang{tie}) AS r FROM documents")
both("ntile_docs", "SELECT doc_id, ntile(4) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS q FROM documents")
frame("dgap_lag", lambda x: x.index.postings.where("term = 'the'").select("docno", (F.col("docno") - F.lag("docno", 1, 0).over(Window.partitionBy("term").orderBy("docno"))).alias("gap")), "SELECT docno, gap FROM gap WHERE term = 'the'")
frame("lead_next_pos", lambda x: an.tokens(x.docs).withColumn("nxt", F.lead("pos").over(Window.partitionBy("docno", "term").orderBy("pos"))).where("nxt is not null").groupBy("docno").agg(F.max(F.col("nxt") - F.col("pos")).alias("widest")),
      "SELECT docno, max(nxt - pos) AS widest FROM (SELECT docno, pos, lead(pos) OVER (PARTITION BY docno, term ORDER BY pos) AS nxt FROM tok) WHERE nxt IS NOT NULL GROUP BY docno")
both("running_density", f"SELECT doc_id, round(avg({D('quality')}) OVER (ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 6) AS density FROM labels")
both("moving_quality", f"SELECT doc_id, round(avg({D('quality')}) OVER (ORDER BY doc_id ROWS BETWEEN 50 PRECEDING AND 50 FOLLOWING), 6) AS q FROM labels")
frame("range_value_sum", lambda x: x.table("events").withColumn("s", F.unix_micros(F.col("ts").cast("timestamp"))).withColumn("total", F.round(F.sum("value").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-3_600_000_000, 3_600_000_000)), 2)).select("event_id", "total"),
      "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND INTERVAL 1 HOUR FOLLOWING), 2) AS total FROM events")
both("first_last_event", "SELECT DISTINCT user_id, first_value(event_id) OVER w AS first_id, last_value(event_id) OVER w AS last_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
frame("zscore_by_segment", lambda x: merge.fuse_zscore(x.segment_run("bm25", "local"), 1 << 30).select("qid", "seg", "docno", "zscore"), "SELECT qid, seg, docno, zscore FROM zbm")
both("share_of_total", f"SELECT lang, count(*) AS n, round({D('count(*)')} / sum(count(*)) OVER (), 6) AS share FROM documents GROUP BY lang")

# --- order, limits, sets ---------------------------------------------------------------------------------------------
frame("topk_hits", lambda x: x.bm25(x.hard).orderBy(F.desc("score"), "qid", "docno").limit(20), "SELECT qid, docno, score FROM bm ORDER BY score DESC, qid, docno LIMIT 20")
frame("offset_page", lambda x: x.bm25(x.hard).orderBy(F.desc("score"), "qid", "docno").offset(20).limit(20), "SELECT qid, docno, score FROM bm ORDER BY score DESC, qid, docno LIMIT 20 OFFSET 20")
both("nulls_last_quality", "SELECT d.doc_id, quality FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id ORDER BY quality NULLS LAST, d.doc_id")
frame("index_order", lambda x: x.index.postings.select("term", "docno").orderBy("term", "docno"), "SELECT term, docno FROM post ORDER BY term, docno")
_A, _B = "SELECT DISTINCT term FROM tok WHERE lang = 'en'", "SELECT DISTINCT term FROM tok WHERE lang = 'de'"


def _terms(x: Fixtures, lang: str) -> DataFrame:
    return an.tokens(x.docs.where(F.col("lang") == lang)).select("term").distinct()


frame("terms_union", lambda x: _terms(x, "en").union(_terms(x, "de")).distinct(), f"{_A} UNION {_B}")
frame("terms_union_all", lambda x: _terms(x, "en").unionAll(_terms(x, "de")), f"{_A} UNION ALL {_B}")
frame("terms_intersect", lambda x: _terms(x, "en").intersect(_terms(x, "de")), f"{_A} INTERSECT {_B}")
frame("terms_except", lambda x: _terms(x, "en").exceptAll(_terms(x, "de")), f"{_A} EXCEPT {_B}")
for op, name in (("intersectAll", "hits_intersect_all"), ("exceptAll", "hits_except_all")):
    frame(name, lambda x, o=op: getattr(x.run_fusion.where("rank <= 20").select("qid", "docno"), o)(x.run_global.where("rank <= 20").select("qid", "docno")),
          f"SELECT qid, docno FROM rf WHERE rank <= 20 {'INTERSECT' if op[0] == 'i' else 'EXCEPT'} ALL SELECT qid, docno FROM rg WHERE rank <= 20")

# --- nested data, copies ---------------------------------------------------------------------------------------------------
frame("positions_array", lambda x: x.index.postings.where("term = 'the'").select("docno", F.size("positions").cast("long").alias("n"), F.array_max("positions").alias("last")), "SELECT docno, len(positions) AS n, list_max(positions) AS last FROM ppost WHERE term = 'the'")
_PAIR = "FROM (SELECT * FROM ppost WHERE term = 'of') a JOIN (SELECT * FROM ppost WHERE term = 'the') b USING (docno)"


def _pair(x: Fixtures, count) -> DataFrame:
    a = x.index.postings.where("term = 'of'").select("docno", F.col("positions").alias("pa"))
    b = x.index.postings.where("term = 'the'").select("docno", F.col("positions").alias("pb"))
    return a.join(b, "docno").select("docno", count(F.col("pa"), F.col("pb")).cast("long").alias("n"))


frame("phrase_by_arrays", lambda x: _pair(x, search.ordered_count), f"SELECT docno, len(list_filter(a.positions, lambda p: list_contains(b.positions, p + 1))) AS n {_PAIR}")
frame("near_by_arrays", lambda x: _pair(x, search.near_count), f"SELECT docno, len(list_filter(a.positions, lambda p: len(list_filter(b.positions, lambda r: abs(p - r) < 8 AND p <> r)) > 0)) AS n {_PAIR}")
frame("map_histogram", lambda x: x.index.postings.groupBy("docno").agg(F.map_from_entries(F.collect_list(F.struct("term", "tf"))).alias("m")).select("docno", F.array_max(F.map_values("m")).alias("top"), F.size("m").cast("long").alias("terms")),
      "SELECT docno, max(tf) AS top, count(*) AS terms FROM post GROUP BY docno")
frame("struct_postings", lambda x: x.index.postings.where("tf > 5").groupBy("term").agg(F.collect_list(F.struct("docno", "tf")).alias("p")).select("term", F.explode("p").alias("e")).select("term", "e.docno", "e.tf"), "SELECT term, docno, tf FROM post WHERE tf > 5")
frame("flatten_turns", lambda x: x.table("conversations").groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "text"))).alias("t")).select("conv_id", F.md5(F.array_join(F.transform("t", lambda e: e["text"]), "|").cast("binary")).alias("digest"), F.size("t").cast("long").alias("turns")),
      "SELECT conv_id, md5(string_agg(text, '|' ORDER BY turn)) AS digest, count(*) AS turns FROM conversations GROUP BY conv_id")
both("exact_copies", "SELECT min(doc_id) AS first_doc, count(*) AS n FROM documents GROUP BY text HAVING count(*) > 1")
frame("distinct_lines", lambda x: x.table("documents").select(F.explode(F.split("text", "\n")).alias("line")).distinct().agg(F.count("*").alias("n")), "SELECT count(DISTINCT line) AS n FROM (SELECT unnest(string_split(text, chr(10))) AS line FROM documents)")


frame("near_copies", lambda x: near_pairs(x.docs), r"""SELECT * FROM (WITH w AS (SELECT doc_id, regexp_split_to_array(text, '\s+') AS w FROM documents),
  sh AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) AS s FROM w WHERE len(w) >= 5),
  n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
  near AS MATERIALIZED (SELECT DISTINCT x.doc_id AS a, y.doc_id AS b FROM sh x JOIN sh y ON x.s = y.s AND x.doc_id < y.doc_id)
SELECT a, b FROM (SELECT a, b, count(*) AS k FROM near JOIN sh x ON x.doc_id = a JOIN sh y ON y.doc_id = b AND y.s = x.s GROUP BY a, b) JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE k / (na.n + nb.n - k) >= 0.5)""")


def _salted(x: Fixtures) -> DataFrame:
    """A hot key counted in two steps: by key and salt, then by key."""
    s = x.table("events").withColumn("salt", F.pmod("event_id", F.lit(16))).groupBy("event_type", "salt").agg(F.count("*").alias("n"))
    return s.groupBy("event_type").agg(F.sum("n").alias("n"))


frame("skew_salted_count", _salted, "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
frame("dev_query_sample", lambda x: x.hard.select("qid").distinct().where("qid * 2654435761 % 100 < 50"), "SELECT DISTINCT qid FROM hard WHERE qid * 2654435761 % 100 < 50")
frame("cosine_topk", lambda x: x.run_vec.where("rank <= 10").select("qid", "doc_id", "score"), "SELECT qid, doc_id, score FROM rv WHERE rank <= 10")

# --- comparisons of runs -------------------------------------------------------------------------------------------------------
frame("run_compare_full_outer", lambda x: x.run_global.where("rank <= 20").select("qid", "docno", F.col("rank").cast("long").alias("ra")).join(
    x.run_fusion.where("rank <= 20").select("qid", "docno", F.col("rank").cast("long").alias("rb")), ["qid", "docno"], "full"),
    "SELECT qid, docno, a.rank AS ra, b.rank AS rb FROM (SELECT * FROM rg WHERE rank <= 20) a FULL JOIN (SELECT * FROM rf WHERE rank <= 20) b USING (qid, docno)")
frame("union_runs", lambda x: x.run_global.where("rank <= 5").select(F.lit("global").alias("run"), "qid", "docno").unionByName(x.run_fusion.where("rank <= 5").select(F.lit("fusion").alias("run"), "qid", "docno")),
      "SELECT 'global' AS run, qid, docno FROM rg WHERE rank <= 5 UNION ALL SELECT 'fusion', qid, docno FROM rf WHERE rank <= 5")


def _run_cube(x: Fixtures) -> DataFrame:
    rows = None
    for model, merge_by, run in (("bm25", "global", x.run_global), ("bm25", "fusion", x.run_fusion)):
        r = run.where("rank <= 100").select(F.lit(model).alias("model"), F.lit(merge_by).alias("merged"), (F.col("docno") % 10).alias("part"))
        rows = r if rows is None else rows.unionByName(r)
    return rows.cube("model", "merged", "part").agg(F.count("*").alias("n"))


frame("run_cube", _run_cube, "SELECT model, merged, part, count(*) AS n FROM (SELECT 'bm25' AS model, 'global' AS merged, docno % 10 AS part FROM rg WHERE rank <= 100 UNION ALL SELECT 'bm25', 'fusion', docno % 10 FROM rf WHERE rank <= 100) GROUP BY CUBE (model, merged, part)")
frame("unpivot_features", lambda x: ps.page_features(x.docs).select("doc_id", "symbols", "capitals").unpivot("doc_id", ["symbols", "capitals"], "feature", "v"),
      "SELECT doc_id, 'symbols' AS feature, symbols AS v FROM feat UNION ALL SELECT doc_id, 'capitals', capitals FROM feat")
frame("count_min_term", lambda x: an.tokens(x.docs).select("term").agg((F.length(F.count_min_sketch("term", F.lit(0.001), F.lit(0.99), F.lit(7))) > 0).alias("sketched")), "SELECT true AS sketched")
frame("correlated_scores", lambda x: x.all_scores.agg(F.round(F.corr("f_spam", "f_quality"), 4).alias("r")), "SELECT round(corr(f_spam, f_quality), 4) AS r FROM allsc")


def _in_window(x: Fixtures) -> DataFrame:
    """Interval join of shipments with the order windows of the same key: an equality, then a range."""
    o = x.table("orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderdate")
    j = x.table("lineitem").select("l_orderkey", "l_linenumber", "l_shipdate").join(o, "l_orderkey")
    return j.where((F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") < F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS"))).select("l_orderkey", "l_linenumber")


frame("shipdate_in_window", _in_window, "SELECT l_orderkey, l_linenumber FROM lineitem JOIN orders ON o_orderkey = l_orderkey WHERE l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 30 DAY")

# --- scalar functions ------------------------------------------------------------------------------------------------------------
frame("scalar_strings", lambda x: x.table("part").select(
    "p_partkey", F.upper("p_name").alias("up"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("head"), F.substring("p_name", 2, 3).alias("mid"), F.translate("p_name", "aeiou", "12345").alias("tr"),
    F.levenshtein("p_name", "p_brand").cast("long").alias("lev"), F.instr("p_name", "e").cast("long").alias("at"), F.startswith("p_name", F.lit("a")).alias("sw"), F.concat_ws("-", "p_name", "p_brand").alias("cat")),
    "SELECT p_partkey, upper(p_name) AS up, split_part(p_name, ' ', 1) AS head, substring(p_name, 2, 3) AS mid, translate(p_name, 'aeiou', '12345') AS tr, levenshtein(p_name, p_brand) AS lev, instr(p_name, 'e') AS at, starts_with(p_name, 'a') AS sw, concat_ws('-', p_name, p_brand) AS cat FROM part")
frame("scalar_arrays", lambda x: x.docs.select("docno", an.tokenize(F.col("text")).alias("a")).where(F.size("a") > 0).select(
    "docno", F.array_join(F.sort_array(F.array_distinct("a")), " ").alias("d"), F.array_join(F.sort_array("a"), " ").alias("s"), F.array_join(F.transform("a", lambda v: F.substring(v, 1, 2)), " ").alias("t"),
    F.array_join(F.filter("a", lambda v: F.length(v) > 3), " ").alias("f"), F.exists("a", lambda v: v == "the").alias("e"), F.aggregate("a", F.lit(0), lambda acc, v: acc + F.length(v)).cast("long").alias("n")),
    "SELECT docno, array_to_string(list_sort(list_distinct(a)), ' ') AS d, array_to_string(list_sort(a), ' ') AS s, array_to_string(list_transform(a, lambda v: substring(v, 1, 2)), ' ') AS t, array_to_string(list_filter(a, lambda v: length(v) > 3), ' ') AS f, list_contains(a, 'the') AS e, CAST(coalesce(list_sum(list_transform(a, lambda v: length(v))), 0) AS BIGINT) AS n FROM (SELECT docno, list(term ORDER BY pos) AS a FROM tok GROUP BY docno)")
frame("scalar_dates", lambda x: x.table("orders").select(
    "o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"), F.year("o_orderdate").cast("long").alias("y"), F.quarter("o_orderdate").cast("long").alias("q"), F.datediff("o_orderdate", F.lit("1992-01-01")).cast("long").alias("days")),
    "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, year(o_orderdate) AS y, quarter(o_orderdate) AS q, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
frame("scalar_math", lambda x: x.table("lineitem").select(
    "l_orderkey", "l_linenumber", F.round(F.log("l_extendedprice"), 6).alias("ln"), F.round(F.log2("l_quantity"), 6).alias("l2"), F.floor("l_extendedprice").cast("long").alias("fl"), F.pmod(F.col("l_partkey"), F.lit(7)).alias("pm"),
    F.round(F.try_divide("l_extendedprice", F.nullif("l_discount", F.lit(0.0))), 2).alias("dv")),
    "SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS ln, round(log2(l_quantity), 6) AS l2, CAST(floor(l_extendedprice) AS BIGINT) AS fl, l_partkey % 7 AS pm, round(l_extendedprice / nullif(l_discount, 0), 2) AS dv FROM lineitem")
frame("scalar_json", lambda x: x.table("events").select("event_id", F.from_json("props", "k int")["k"].alias("k"), F.variant_get(F.try_parse_json("props"), "$.k", "int").alias("v")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, CAST(json_extract_string(props, '$.k') AS INTEGER) AS v FROM events")

# --- SQL forms ----------------------------------------------------------------------------------------------------------------


def sql_form(name: str, text: str, oracle: str) -> None:
    """Spark SQL over the stored index's views."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        from .functions.registered import register_functions

        x = Fixtures(spark, sf_dir)
        register_functions(spark)
        for n, df in (("v_postings", x.index.postings), ("v_terms", x.index.terms), ("v_lengths", x.index.lengths), ("v_stats", x.stats), ("v_queries", x.hard), ("v_tokens", an.tokens(x.docs))):
            df.createOrReplaceTempView(n)
        return spark.sql(text)

    QUERIES[name], ORACLES[name] = run, sql(oracle)


sql_form("sql_cte_bm25", """
WITH q AS (SELECT qid, term, qtf, df FROM v_queries JOIN v_terms USING (term)),
     hits AS (SELECT qid, docno, qtf, tf, df, dl FROM v_postings JOIN q USING (term))
SELECT qid, docno, round(sum(qtf * bm25_term(tf, dl, avgdl, n, df)), 6) AS score FROM hits CROSS JOIN v_stats GROUP BY qid, docno""", "SELECT qid, docno, score FROM bm")
sql_form("sql_scalar_subquery_idf", "SELECT term, round(ln((SELECT n FROM v_stats) / df), 6) AS idf FROM v_terms WHERE df > (SELECT avg(df) FROM v_terms)", "SELECT term, round(ln(n / df), 6) AS idf FROM ts, (SELECT n FROM st) WHERE df > (SELECT avg(df) FROM ts)")
sql_form("sql_exists", "SELECT docno FROM v_lengths l WHERE EXISTS (SELECT 1 FROM v_postings p WHERE p.docno = l.docno AND p.term = 'the' AND p.tf > 3)", "SELECT docno FROM post WHERE term = 'the' AND tf > 3")
sql_form("sql_correlated_df", "SELECT qid, term, (SELECT df FROM v_terms t WHERE t.term = q.term) AS df FROM v_queries q", "SELECT qid, term, df FROM hard JOIN ts USING (term)")
sql_form("sql_lateral_terms", "SELECT q.qid, t.docno FROM (SELECT DISTINCT qid, term FROM v_queries WHERE qpos = 0) q, LATERAL (SELECT docno FROM v_postings p WHERE p.term = q.term) t", "SELECT qid, docno FROM hard JOIN post USING (term) WHERE qpos = 0")
sql_form("sql_qualified_rank", "SELECT qid, docno, r FROM (SELECT qid, docno, row_number() OVER (PARTITION BY qid ORDER BY tf DESC, docno) AS r FROM v_postings JOIN v_queries USING (term) WHERE qpos = 0) WHERE r <= 5",
         "SELECT qid, docno, row_number() OVER (PARTITION BY qid ORDER BY tf DESC, docno) AS r FROM hard JOIN post USING (term) WHERE qpos = 0 QUALIFY r <= 5")
sql_form("sql_ql_functions", "SELECT qid, docno, round(sum(ql_term(tf, cf, c)), 6) AS part FROM v_postings JOIN v_queries USING (term) JOIN v_terms USING (term) CROSS JOIN v_stats GROUP BY qid, docno",
         "SELECT qid, docno, round(sum(ln(1 + tf * c / (1000::DOUBLE * cf))), 6) AS part FROM hard JOIN post USING (term) JOIN ts USING (term), (SELECT c FROM st) GROUP BY qid, docno")
sql_form("sql_codec_functions", "SELECT term, CAST(sum(gamma_bits(tf)) AS BIGINT) AS g, CAST(sum(delta_bits(tf)) AS BIGINT) AS d, max(golomb_b(n, df)) AS b FROM v_postings JOIN v_terms USING (term) CROSS JOIN v_stats GROUP BY term",
         "SELECT term, CAST(sum(2 * (length(bin(tf)) - 1) + 1) AS BIGINT) AS g, CAST(sum(length(bin(tf)) - 1 + 2 * (length(bin(length(bin(tf)))) - 1) + 1) AS BIGINT) AS d, max(b) AS b FROM post JOIN gp USING (term) GROUP BY term")
