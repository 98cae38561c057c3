"""Registered queries of the retrieval methods, each with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .fixtures import Fixtures
from .operators import analysis as an
from .operators import codecs, measures, merge, search
from .operators import index as ix
from .operators import pagescores as ps
from .oracle import sql
from .session import scratch_path
from .sources import store

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None, name: str | None = None):
    """Registers f(fixtures) under its name."""

    def wrap(f):
        key = name or f.__name__
        QUERIES[key] = lambda spark, sf_dir: f(Fixtures(spark, sf_dir))
        if oracle is not None:
            ORACLES[key] = sql(oracle)
        return f

    return wrap


# --- analysis and index construction ------------------------------------------------------------------

LISTS = "SELECT term, count(*) AS df, string_agg(CAST(docno AS VARCHAR), ',' ORDER BY docno) AS docnos, string_agg(CAST(tf AS VARCHAR), ',' ORDER BY docno) AS tfs FROM post GROUP BY term"
LISTS_BY_TF = LISTS.replace("ORDER BY docno", "ORDER BY tf DESC, docno")
_GB = "(gap - 1) // {b} + 1 + CASE WHEN {b} = 1 THEN 0 WHEN (gap - 1) % {b} < (1 << length(bin({b} - 1))) - {b} THEN length(bin({b} - 1)) - 1 ELSE length(bin({b} - 1)) END"


@query("SELECT docno, pos, term FROM tok")
def tokens(x):
    return an.tokens(x.docs)


@query("SELECT doc_id, row_number() OVER (ORDER BY doc_id) AS docno FROM documents")
def numbered_docs(x):
    return an.number_documents(x.table("documents").select("doc_id"), "doc_id").select("doc_id", "docno")


@query("SELECT term, docno, tf FROM post")
def postings_tf(x):
    return an.term_frequencies(an.tokens(x.docs))


@query("SELECT term, docno, tf, array_to_string(positions, ',') AS positions FROM ppost")
def postings_positions(x):
    return ix.build_positional(x.docs).select("term", "docno", "tf", F.array_join(F.transform("positions", lambda p: p.cast("string")), ",").alias("positions"))


@query(r"SELECT docno, pos, regexp_replace(regexp_replace(term, 'ies$', 'y'), '([^s])s$', '\1') AS term FROM tok")
def tokens_stemmed(x):
    return an.tokens(x.docs).withColumn("term", an.stem_plural(F.col("term")))


@query()
def tokens_porter(x):
    return an.stem_vocabulary(an.tokens(x.docs)).groupBy("term").agg(F.count("*").alias("cf"))


def _joined(df: DataFrame) -> DataFrame:
    return df.select(
        "term", "df", F.array_join(F.transform("postings", lambda p: p["docno"].cast("string")), ",").alias("docnos"),
        F.array_join(F.transform("postings", lambda p: p["tf"].cast("string")), ",").alias("tfs"),
    )


query(LISTS, "index_buffered")(lambda x: _joined(ix.build_buffered(x.docs)))
query(LISTS_BY_TF, "index_buffered_by_tf")(lambda x: _joined(ix.build_buffered(x.docs, "tf")))
for _source in ("marker", "join", "buffer"):
    query(LISTS, f"index_sorted_{_source}")(lambda x, s=_source: ix.list_rows(ix.decode_lists(ix.build_sorted(x.docs, s))))
query(LISTS, "index_local_merge")(lambda x: ix.list_rows(ix.build_local_merge(x.docs, 20_000)))
query(LISTS, "index_doc_partitioned")(lambda x: ix.list_rows(ix.build_doc_partitioned(x.docs).drop("seg")))
query(LISTS, "index_external_sort")(lambda x: ix.list_rows(ix.build_external_sort(x.docs)))
query(LISTS, "index_partial_lists")(lambda x: ix.list_rows(ix.build_partial_lists(x.docs)))
query(LISTS, "index_blocked")(lambda x: ix.list_rows(ix.decode_lists(ix.build_blocked(x.docs))))


@query(LISTS)
def index_incremental(x):
    half = F.col("docno") % 2 == 0
    return ix.list_rows(ix.compact(ix.append_batch(ix.append_batch([], x.docs.where(half)), x.docs.where(~half))))


@query("SELECT l_partkey AS term, count(*) AS df, string_agg(CAST(docno AS VARCHAR), ',' ORDER BY docno) AS docnos, string_agg(CAST(tf AS VARCHAR), ',' ORDER BY docno) AS tfs FROM (SELECT l_partkey, l_orderkey AS docno, count(*) AS tf FROM lineitem GROUP BY ALL) GROUP BY 1")
def incidence_index(x):
    return ix.list_rows(x.table("lineitem").groupBy(F.col("l_partkey").alias("term"), F.col("l_orderkey").alias("docno")).agg(F.count("*").alias("tf")))


@query("SELECT event_type AS term, count(*) AS df, string_agg(CAST(docno AS VARCHAR), ',' ORDER BY docno) AS docnos, string_agg(CAST(tf AS VARCHAR), ',' ORDER BY docno) AS tfs FROM (SELECT event_type, user_id + 1 AS docno, count(*) AS tf FROM events GROUP BY ALL) GROUP BY 1")
def skew_index(x):
    post = x.table("events").groupBy(F.col("event_type").alias("term"), (F.col("user_id") + 1).alias("docno")).agg(F.count("*").alias("tf"))
    n = 1 + (post.agg(F.max("docno")).first()[0] or 0)
    rows = ix.by_term_docno(post.join(post.groupBy("term").agg(F.count("*").alias("df")), "term"))
    return ix.list_rows(ix.decode_lists(ix.encode_sorted(rows, n)))


@query("SELECT term, df FROM ts")
def marker_partial_df(x):
    return an.analyze_arrow(x.docs).where("kind = 'm'").groupBy("term").agg(F.sum("tf").alias("df"))


@query("SELECT term, df AS rows, true AS in_place FROM ts")
def directory(x):
    """Each list's rows, and whether the rows that the directory names are that list's: one list after another in each file."""
    d = store.build_directory(x.spark, x.index.path)
    follows = F.coalesce(F.lag(F.col("first_row") + F.col("rows")).over(Window.partitionBy("file_path").orderBy("first_row")), F.lit(0)) == F.col("first_row")
    return d.withColumn("_f", follows).groupBy("term").agg(F.sum("rows").alias("rows"), F.bool_and("_f").alias("in_place"))


@query(f"SELECT term, df, CAST(ceil(sum({_GB.format(b='b')} + 2 * (length(bin(tf)) - 1) + 1) / 8) AS BIGINT) AS bytes, true AS in_place FROM gap JOIN gp USING (term) GROUP BY term, df")
def raw_directory(x):
    """The directory of raw postings files: bytes of each list by its offsets, which follow each other in a file."""
    d = x.raw_directory
    follows = F.coalesce(F.lag(F.col("at") + F.col("size")).over(Window.partitionBy("file").orderBy("at")), F.lit(0)) == F.col("at")
    return d.withColumn("_f", follows).groupBy("term").agg(F.sum("n").cast("long").alias("df"), F.sum("size").alias("bytes"), F.bool_and("_f").alias("in_place"))


@query("SELECT docno, dl FROM len")
def doc_lengths_side(x):
    return an.analyze_arrow(x.docs, markers=False).where("kind = 'l'").select("docno", F.col("tf").alias("dl"))


@query("SELECT docno, dl FROM len WHERE dl > 0")
def doc_lengths_job(x):
    return an.document_lengths(an.tokens(x.docs))


@query(
    "SELECT count(*) AS terms, CAST(sum(strlen(term)) AS BIGINT) AS plain_bytes, CAST(sum(shared) AS BIGINT) AS shared_chars FROM (SELECT term, "
    "CASE WHEN rn % 16 = 0 OR prev IS NULL THEN 0 ELSE coalesce(list_max(list_filter(range(1, least(length(prev), length(term)) + 1), lambda i: prev[1:i] = term[1:i])), 0) END AS shared "
    "FROM (SELECT term, lag(term) OVER (ORDER BY term) AS prev, row_number() OVER (ORDER BY term) - 1 AS rn FROM ts))"
)
def front_code_cost(x):
    numbered = an.number_documents(x.index.terms.select("term"), "term").withColumn("i", F.col("docno") - 1)
    prev = numbered.select(F.col("term").alias("prev"), (F.col("i") + 1).alias("i"))
    both = numbered.join(prev, "i", "left")
    shared = F.size(F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.least(F.length("prev"), F.length("term")))), lambda i: F.substring("prev", F.lit(1), i) == F.substring("term", F.lit(1), i)))
    s = F.when((F.col("i") % 16 == 0) | F.col("prev").isNull(), 0).otherwise(shared)
    return both.agg(F.count("*").alias("terms"), F.sum(F.octet_length("term")).alias("plain_bytes"), F.sum(s).cast("long").alias("shared_chars"))


@query("SELECT term FROM ts")
def front_coded_vocabulary(x):
    return ix.front_decoded(ix.front_coded(x.index.terms))


@query("SELECT term, docno, gap FROM gap")
def dgaps(x):
    return ix.dgaps(x.index.postings.select("term", "docno")).select("term", "docno", "gap")


def _coded(x, with_b: bool = True) -> DataFrame:
    g = ix.dgaps(x.index.postings.select("term", "docno", "tf"))
    if not with_b:
        return g
    t = x.index.terms.crossJoin(F.broadcast(x.stats.select("n")))
    return g.join(t.withColumn("b", codecs.golomb_parameter(F.col("n"), F.col("df"))).select("term", "df", "b"), "term")


@query("SELECT term, df, b, b_approx FROM gp")
def golomb_param(x):
    t = x.index.terms.crossJoin(F.broadcast(x.stats.select("n")))
    return t.select("term", "df", codecs.golomb_parameter(F.col("n"), F.col("df")).alias("b"), codecs.golomb_parameter(F.col("n"), F.col("df"), "approx").alias("b_approx"))




@query(f"SELECT term, CAST(sum({_GB.format(b='b')}) AS BIGINT) AS bits FROM gap JOIN gp USING (term) GROUP BY term")
def golomb_cost(x):
    return _coded(x).groupBy("term").agg(F.sum(codecs.golomb_bits(F.col("gap"), F.col("b"))).alias("bits"))


@query(f"SELECT term, CAST(sum({_GB.format(b='r')}) AS BIGINT) AS bits FROM gap JOIN (SELECT term, CAST(1 << (length(bin(b)) - 1) AS BIGINT) AS r FROM gp) USING (term) GROUP BY term")
def rice_cost(x):
    return _coded(x).groupBy("term").agg(F.sum(codecs.golomb_bits(F.col("gap"), codecs.rice_parameter(F.col("b")))).alias("bits"))


@query("SELECT term, CAST(sum(2 * (length(bin(gap)) - 1) + 1) AS BIGINT) AS bits, CAST(sum(2 * (length(bin(tf)) - 1) + 1) AS BIGINT) AS tf_bits FROM gap GROUP BY term")
def gamma_cost(x):
    return _coded(x, False).groupBy("term").agg(F.sum(codecs.gamma_bits(F.col("gap"))).alias("bits"), F.sum(codecs.gamma_bits(F.col("tf"))).alias("tf_bits"))


@query("SELECT term, CAST(sum(length(bin(gap)) - 1 + 2 * (length(bin(length(bin(gap)))) - 1) + 1) AS BIGINT) AS bits FROM gap GROUP BY term")
def delta_cost(x):
    return _coded(x, False).groupBy("term").agg(F.sum(codecs.delta_bits(F.col("gap"))).alias("bits"))


@query("SELECT term, CAST(sum(8 * CAST(ceil(length(bin(gap)) / 7) AS BIGINT)) AS BIGINT) AS bits FROM gap GROUP BY term")
def vbyte_cost(x):
    return _coded(x, False).groupBy("term").agg(F.sum(codecs.vbyte_bits(F.col("gap"))).alias("bits"))


@query("SELECT code, 0 AS mismatches FROM (VALUES ('golomb'), ('rice'), ('gamma'), ('delta'), ('vbyte')) v(code)")
def codec_roundtrip(x):
    """Postings that differ after coding and decoding: those of the shuffle-sorted build, which needs no stored index."""
    rows = an.analyze_arrow(x.docs).where("kind <> 'l'").select("term", "docno", "tf", F.lit(None).cast("long").alias("df"))
    n = x.docs.agg(F.max("docno")).first()[0] or 1
    codes = ("golomb", "rice", "gamma", "delta", "vbyte")
    none = x.spark.createDataFrame([(c, 0) for c in codes], "code string, mismatches long")
    odd = ix.roundtrip(ix.by_term_docno(rows), n, codes).unionByName(none)
    return odd.groupBy("code").agg(F.sum("mismatches").cast("int").alias("mismatches"))


@query(
    f"SELECT count(DISTINCT term) AS lists, count(*) AS postings, CAST(sum({_GB.format(b='b')} + 2 * (length(bin(tf)) - 1) + 1) AS BIGINT) AS bits, "
    f"round(sum({_GB.format(b='b')} + 2 * (length(bin(tf)) - 1) + 1) / 8 / max(n), 6) AS bytes_per_doc FROM gap JOIN gp USING (term), st"
)
def index_size_bits(x):
    packed = ix.build_sorted(x.docs, "marker")
    s = packed.agg(F.countDistinct("term").alias("lists"), F.sum("n").alias("postings"), F.sum("bits").alias("bits")).crossJoin(F.broadcast(x.stats.select("n")))
    return s.select("lists", "postings", "bits", F.round(F.col("bits") / 8 / F.col("n"), 6).alias("bytes_per_doc"))


# --- search -------------------------------------------------------------------------------------------------

BM = "SELECT qid, docno, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM bm QUALIFY rank <= 100"
QL = BM.replace("FROM bm", "FROM ql")


def _top(df: DataFrame, k: int = 100) -> DataFrame:
    return search.top_k(df, k).select("qid", "docno", "score", F.col("rank").cast("long").alias("rank"))


@query(BM)
def bm25_files(x):
    i = x.index
    pushed = search.only_terms(i.postings, x.hard).select("term", "docno", "tf", "dl")
    return _top(search.bm25(x.hard, pushed, i.lengths, i.stats, i.terms))


@query(BM)
def bm25_raw(x):
    """Lists fetched by byte offset from raw postings files: the directory says where, nothing else is read."""
    return _top(x.bm25(x.hard, postings=x.fetch_raw(x.hard)))


@query(BM)
def bm25_cached(x):
    near = x.index.postings.select("term", "docno", "tf", "dl").persist()
    return _top(x.bm25(x.hard, postings=near))


@query(BM)
def bm25_export(x):
    copy = store.export_index(x.index, scratch_path(x.spark, "export"))
    return _top(search.bm25(x.hard, copy.postings.select("term", "docno", "tf", "dl"), copy.lengths, copy.stats, copy.terms))


@query(BM)
def bm25_directory(x):
    lists = store.read_by_directory(x.spark, store.build_directory(x.spark, x.index.path), x.hard)
    return _top(x.bm25(x.hard, postings=lists.select("term", "docno", "tf", "dl")))


query(BM, "bm25_taat")(lambda x: _top(search.term_at_a_time(x.hard, x.index.postings.select("term", "docno", "tf"), x.index.lengths, x.stats, x.index.terms)))
query(BM, "bm25_daat")(lambda x: _top(search.document_at_a_time(x.hard, x.index.postings.select("term", "docno", "tf"), x.index.lengths, x.stats, x.index.terms, 100)))
query(BM, "bm25_scan")(lambda x: _top(search.scan(x.hard, x.docs)))
for _form in ("sparse", "dense"):
    query(QL, f"ql_{_form}")(lambda x, f=_form: _top(search.query_likelihood(x.hard, x.index.postings.select("term", "docno", "tf", "dl"), x.index.lengths, x.stats, x.index.terms, form=f)))


@query("SELECT qid, docno, score FROM (SELECT qid, docno, round(sum(ln((n - df + 0.5::DOUBLE) / (df + 0.5::DOUBLE)) * tf * 1.5::DOUBLE / (tf + 0.5::DOUBLE * (0.7::DOUBLE + 0.3::DOUBLE * dl / avgdl))), 6) AS score FROM hard JOIN post USING (term) JOIN ts USING (term) JOIN len USING (docno), st GROUP BY qid, docno)")
def bm25_idf_classic(x):
    i = x.index
    return search.bm25(x.hard, i.postings, i.lengths, i.stats, i.terms, kind="classic")


def _pos(x) -> DataFrame:
    return x.index.postings


def _pruned(x, scope: str = "all") -> DataFrame:
    # over four languages no term is frequent enough for 0.12: the threshold is set per query set
    return x.kept(f"cliques-{scope}", lambda: search.prune_cliques(search.cliques(x.stop), x.index.terms, x.stats, 0.7, scope))


@query("SELECT qid, kind, a, b, docno, n FROM cm_h")
def mrf_cliques(x):
    return search.clique_matches(search.cliques(x.hard), _pos(x))


@query("SELECT qid, kind, a, b, cf FROM cc_h")
def mrf_clique_counts(x):
    return search.clique_counts(search.clique_matches(search.cliques(x.hard), _pos(x)))


MRF = "SELECT qid, docno, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM mrf_{} QUALIFY rank <= 100"
query(MRF.format("h"), "mrf_full")(lambda x: _top(search.mrf(search.cliques(x.hard), _pos(x), x.index.lengths, x.stats)))
query(MRF.format("s"), "mrf_stop_queries")(lambda x: _top(search.mrf(search.cliques(x.stop), _pos(x), x.index.lengths, x.stats)))
query(MRF.format("p"), "mrf_pruned")(lambda x: _top(search.mrf(_pruned(x), _pos(x), x.index.lengths, x.stats)))
query(MRF.format("pp"), "mrf_pruned_pairs_only")(lambda x: _top(search.mrf(_pruned(x, "pairs"), _pos(x), x.index.lengths, x.stats)))


@query(
    "SELECT f.qid, cliques_full, cliques_pruned, postings_full, coalesce(postings_pruned, 0) AS postings_pruned FROM "
    "(SELECT qid, count(*) AS cliques_full, CAST(sum(CASE WHEN kind = 'term' THEN df ELSE 0 END) AS BIGINT) AS postings_full FROM cl_s LEFT JOIN ts ON term = a GROUP BY qid) f LEFT JOIN "
    "(SELECT qid, count(*) AS cliques_pruned, CAST(sum(CASE WHEN kind = 'term' THEN df ELSE 0 END) AS BIGINT) AS postings_pruned FROM cl_p LEFT JOIN ts ON term = a GROUP BY qid) p USING (qid)"
)
def pruning_report(x):
    def report(c, tag):
        t = x.index.terms.select(F.col("term").alias("a"), "df")
        return c.join(t, "a", "left").groupBy("qid").agg(F.count("*").alias(f"cliques_{tag}"), F.sum(F.when(F.col("kind") == "term", F.col("df")).otherwise(0)).alias(f"postings_{tag}"))

    full, some = report(search.cliques(x.stop), "full"), report(_pruned(x), "pruned")
    return full.join(some, "qid", "left").withColumn("postings_pruned", F.coalesce("postings_pruned", F.lit(0)))


# --- segments and merging -----------------------------------------------------------------------------------------

@query("SELECT 3 AS seg, * FROM (SELECT qid, docno, score FROM lbm WHERE seg = 3)")
def segment_alone(x):
    """One segment's searcher: its own index, no other in sight."""
    i = x.segments.alone(3)
    return search.bm25(x.hard, i.postings.select("term", "docno", "tf", "dl"), i.lengths, i.stats, i.terms).select(F.lit(3).alias("seg"), "qid", "docno", "score")


query("SELECT seg, qid, docno, score FROM lbm", "seg_local_bm25")(lambda x: x.segment_run("bm25", "local"))
query("SELECT seg, qid, docno, score FROM lql", "seg_local_ql")(lambda x: x.segment_run("ql", "local"))


@query("SELECT term, df, cf FROM ts")
def global_stats(x):
    return merge.global_statistics(x.seg_terms, x.seg_stats)[0]


@query("SELECT seg, term, docno, tf, df AS gdf, cf AS gcf, n AS gn, c AS gc FROM spost JOIN ts USING (term), (SELECT n, c FROM st)")
def propagated_index(x):
    terms, stats = merge.global_statistics(x.seg_terms, x.seg_stats)
    new = merge.propagate_statistics(x.segments.postings, terms, stats).drop("gn", "gc")
    return store.write_back(x.segments, new, stats, scratch_path(x.spark, "propagated")).select("seg", "term", "docno", "tf", "gdf", "gcf", "gn", "gc")


RUN = "SELECT qid, docno, score, rank FROM {} WHERE rank <= 100"


def _run(x, model: str, how: str) -> DataFrame:
    out = x.as_run(x.merged(model, how), "zscore" if how == "zscore" else "score").where("rank <= 100")
    return out.select("qid", "docno", "score", F.col("rank").cast("long").alias("rank"))


query(RUN.format("rg"), "merge_global_bm25")(lambda x: _run(x, "bm25", "global"))
query(RUN.format("rql"), "merge_global_ql")(lambda x: _run(x, "ql", "global"))
query(RUN.format("rf"), "merge_fusion_bm25")(lambda x: _run(x, "bm25", "zscore"))
query("SELECT * FROM (SELECT qid, docno, zscore AS score, row_number() OVER (PARTITION BY qid ORDER BY zscore DESC, docno) AS rank FROM zql) WHERE rank <= 100", "merge_fusion_ql")(lambda x: _run(x, "ql", "zscore"))
query("SELECT * FROM (SELECT qid, docno, score, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM lbm) WHERE rank <= 100", "merge_raw_bm25")(lambda x: _run(x, "bm25", "raw"))


@query("SELECT model, 0 AS differing FROM (VALUES ('bm25'), ('ql'), ('mrf')) v(model)")
def global_equals_single(x):
    """Scores of segments with global statistics against one index: rows that differ. MRF: as its figures are sums over segments."""
    i = x.index
    single = {"bm25": x.bm25(x.hard), "ql": search.query_likelihood(x.hard, i.postings, i.lengths, i.stats, i.terms)}
    out = None
    for model in ("bm25", "ql"):
        a, b = x.segment_run(model, "global").select("qid", "docno", "score"), single[model].select("qid", "docno", "score")
        odd = a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").cast("int").alias("differing")).select(F.lit(model).alias("model"), "differing")
        out = odd if out is None else out.unionByName(odd)
    c = search.cliques(x.hard)
    whole = search.clique_counts(search.clique_matches(c, i.postings))
    parts = search.clique_matches(c, i.postings).groupBy("qid", "kind", "a", "b", merge.segment().alias("seg")).agg(F.sum("n").alias("n"))
    summed = parts.groupBy("qid", "kind", "a", "b").agg(F.sum("n").alias("cf"))
    odd = whole.exceptAll(summed).unionByName(summed.exceptAll(whole)).agg(F.count("*").cast("int").alias("differing")).select(F.lit("mrf").alias("model"), "differing")
    return out.unionByName(odd)


@query("SELECT qid, seg, count(*) AS hits, CASE WHEN abs(avg(zscore)) < 1e-5 THEN 0 ELSE round(avg(zscore), 4) END AS mean, coalesce(round(var_samp(zscore), 4), 0) AS variance FROM zbm GROUP BY qid, seg")
def fusion_moments(x):
    z = merge.zscores(x.segment_run("bm25", "local"))
    m = F.avg("zscore")
    return z.groupBy("qid", "seg").agg(F.count("*").alias("hits"), F.when(F.abs(m) < 1e-5, 0.0).otherwise(F.round(m, 4)).alias("mean"), F.coalesce(F.round(F.var_samp("zscore"), 4), F.lit(0.0)).alias("variance"))


@query("SELECT CAST(doc_id % 10 AS INTEGER) AS seg, count(*) AS n, round(avg(f_quality), 6) AS quality, round(var_samp(f_quality), 6) AS quality_var, round(avg(f_spam), 6) AS spam, round(avg(f_adult), 6) AS adult FROM scores GROUP BY 1")
def segment_quality(x):
    return x.scores.groupBy(F.pmod("doc_id", F.lit(10)).cast("int").alias("seg")).agg(
        F.count("*").alias("n"), F.round(F.avg("f_quality"), 6).alias("quality"), F.round(F.var_samp("f_quality"), 6).alias("quality_var"),
        F.round(F.avg("f_spam"), 6).alias("spam"), F.round(F.avg("f_adult"), 6).alias("adult"))


@query("SELECT seg, CAST(sum(f) AS BIGINT) AS fusion_hits, CAST(sum(g) AS BIGINT) AS global_hits FROM (SELECT CAST(doc_id % 10 AS INTEGER) AS seg, 1 AS f, 0 AS g FROM rf WHERE rank <= 10 UNION ALL SELECT CAST(doc_id % 10 AS INTEGER), 0, 1 FROM rg WHERE rank <= 10) GROUP BY seg")
def segment_mix(x):
    seg = F.pmod("doc_id", F.lit(10)).cast("int").alias("seg")
    a = x.run_fusion.where("rank <= 10").select(seg, F.lit(1).alias("f"), F.lit(0).alias("g"))
    b = x.run_global.where("rank <= 10").select(seg, F.lit(0).alias("f"), F.lit(1).alias("g"))
    return a.unionByName(b).groupBy("seg").agg(F.sum("f").alias("fusion_hits"), F.sum("g").alias("global_hits"))


TIER = "CASE WHEN quality = 1 THEN 0 WHEN quality IS NULL THEN 1 ELSE 2 END"


@query(f"SELECT * FROM (SELECT qid, docno, score, tier, row_number() OVER (PARTITION BY qid ORDER BY tier, score DESC, docno) AS rank FROM (SELECT bm.*, {TIER} AS tier FROM bm LEFT JOIN labels ON doc_id = docno - 1)) WHERE rank <= 10")
def tiered_search(x):
    tier = F.when(F.col("quality") == 1, 0).when(F.col("quality").isNull(), 1).otherwise(2)
    s = x.bm25(x.hard).withColumn("doc_id", F.col("docno") - 1).join(x.table("labels").select("doc_id", "quality"), "doc_id", "left").withColumn("tier", tier)
    return merge.search_tiers(s, 10).select("qid", "docno", "score", "tier", F.col("rank").cast("long").alias("rank"))


_SK = "(SELECT docno, CASE WHEN doc_id IN (SELECT doc_id FROM labels WHERE quality = 0) THEN 1 ELSE 0 END AS seg FROM docs)"
_W11 = (
    "SELECT p.seg, qid, docno, round(sum(qtf * ln(1 + (n - df + 0.5::DOUBLE) / (df + 0.5::DOUBLE)) * tf * 1.5::DOUBLE / (tf + 0.5::DOUBLE * (0.7::DOUBLE + 0.3::DOUBLE * dl / avgdl))), 6) AS score "
    f"FROM hard JOIN (SELECT post.*, k.seg FROM post JOIN {_SK} k USING (docno)) p USING (term) JOIN (SELECT seg, term, count(*) AS df FROM post JOIN {_SK} k USING (docno) GROUP BY seg, term) t ON t.seg = p.seg AND t.term = hard.term "
    f"JOIN (SELECT seg, count(*) AS n, sum(dl) / count(*) AS avgdl FROM len JOIN {_SK} k USING (docno) GROUP BY seg) s ON s.seg = p.seg JOIN len USING (docno) GROUP BY p.seg, qid, docno"
)


def _w11_sql(method: str, ranked: str) -> str:
    return (
        f"SELECT '{method}' AS method, round(sum(rel) / 10 / count(DISTINCT qid), 6) AS p10, round(avg(CAST(seg AS DOUBLE)), 6) AS bad_share FROM (SELECT t.qid, t.seg, coalesce(r.rel, 0) AS rel FROM "
        f"(SELECT *, docno - 1 AS doc_id FROM ({ranked}) WHERE rank <= 10) t LEFT JOIN cleanrel r ON r.qid = t.qid AND r.doc_id = t.doc_id)"
    )


@query(
    _w11_sql("fusion", "SELECT qid, seg, docno, row_number() OVER (PARTITION BY qid ORDER BY z DESC, docno) AS rank FROM (SELECT qid, seg, docno, CASE WHEN sd > 0 THEN round((score - m) / sd, 6) ELSE 0 END AS z FROM "
             f"(SELECT *, avg(score) OVER (PARTITION BY qid, seg) AS m, stddev_samp(score) OVER (PARTITION BY qid, seg) AS sd FROM (SELECT * FROM ({_W11}) QUALIFY row_number() OVER (PARTITION BY qid, seg ORDER BY score DESC, docno) <= 2000)))")
    + " UNION ALL " + _w11_sql("global", f"SELECT bm.*, seg, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docno) AS rank FROM bm JOIN {_SK} k USING (docno)")
)
def w11_two_segments(x):
    """Fusion against global order where one segment holds the low-quality documents: method, P@10, share of the bad segment."""
    seg = merge.skewed_segment(x.docs, x.table("labels")).select("docno", "seg")
    post = x.index.postings.select("term", "docno", "tf").join(seg, "docno")
    by = x.index.lengths.join(seg, "docno").groupBy("seg").agg(F.count("*").alias("n"), F.sum("dl").alias("c")).withColumn("avgdl", F.col("c") / F.col("n"))
    terms = an.term_statistics(post, "seg")
    local = search.bm25(x.hard, post, x.index.lengths, by, terms, by=["seg"])
    gt, gs = merge.global_statistics(terms, by)
    shared = search.bm25(x.hard, post, x.index.lengths, gs, gt, by=["seg"])
    out = None
    for name, run in (("fusion", merge.fuse_zscore(search.top_k(local, 2000, ["qid", "seg"]), 1000)), ("global", merge.merge_scores(shared, 1000))):
        top = run.where("rank <= 10").withColumn("doc_id", F.col("docno") - 1)
        j = measures.judged(top, x.clean_qrels).join(top.select("qid", "doc_id", "seg"), ["qid", "doc_id"])
        row = j.agg(F.round(F.sum("rel") / 10 / F.countDistinct("qid"), 6).alias("p10"), F.round(F.avg(F.col("seg").cast("double")), 6).alias("bad_share")).select(F.lit(name).alias("method"), "p10", "bad_share")
        out = row if out is None else out.unionByName(row)
    return out


# --- page scores ------------------------------------------------------------------------------------------------------

query("SELECT doc_id, symbols, capitals, distinct_words, repeated_lines, length FROM feat", "page_features")(lambda x: ps.page_features(x.docs))
query("SELECT doc_id, f_spam FROM spam", "spam_scores")(lambda x: ps.spam_score(ps.page_features(x.docs)))
query("SELECT doc_id, f_adult FROM adult", "adult_scores")(lambda x: ps.adult_score(x.docs, ps.adult_lexicon(x.docs, x.table("labels").where(~ps.held_out(F.col("doc_id"))))))


@query()
def quality_model(x):
    f = ps.page_features(x.docs)
    return ps.predict_quality(ps.fit_quality(f, x.table("labels")), f)


query("SELECT count(*) AS retrieved, round(avg(CASE WHEN s.doc_id IS NULL THEN 0 ELSE 1 END), 6) AS coverage FROM rg LEFT JOIN scores s USING (doc_id)", "score_coverage")(lambda x: ps.coverage(x.run_global, x.scores))
POST = "SELECT qid, docno, score, rank FROM {} WHERE rank <= 1000"


def _post(df: DataFrame) -> DataFrame:
    return df.select("qid", "docno", "score", F.col("rank").cast("long").alias("rank"))


query(POST.format("cons"), "rescore_conservative")(lambda x: _post(ps.postprocess(x.deep_global, x.scores, ps.CONSERVATIVE)))
query(POST.format("mod"), "rescore_moderate")(lambda x: _post(ps.postprocess(x.deep_global, x.scores, ps.MODERATE)))
query(POST.format("modf"), "rescore_fusion_moderate")(lambda x: _post(ps.postprocess(x.deep_fusion, x.scores, ps.MODERATE)))
query(POST.format("modsh"), "rescore_shifted")(lambda x: _post(ps.postprocess(x.deep_fusion, x.scores, ps.MODERATE, sign="shifted")))


@query(
    "SELECT setting, count(*) AS kept, CAST(sum(CASE WHEN rank <= 10 THEN coalesce(r.rel, 0) ELSE 0 END) AS BIGINT) AS relevant_at_10 FROM ("
    "SELECT setting, qid, doc_id, row_number() OVER (PARTITION BY setting, qid ORDER BY round(score * pow(fq, aq), 6) DESC, docno) AS rank FROM sc_rg, "
    "(VALUES ('conservative', 0.9::DOUBLE, 0.9::DOUBLE, 0.1::DOUBLE), ('moderate', 0.75::DOUBLE, 0.75::DOUBLE, 0.25::DOUBLE), ('strict', 0.5::DOUBLE, 0.5::DOUBLE, 0.5::DOUBLE)) g(setting, ta, tsp, aq) WHERE fa < ta AND fs < tsp) x "
    "LEFT JOIN cleanrel r ON r.qid = x.qid AND r.doc_id = x.doc_id WHERE rank <= 1000 GROUP BY setting"
)
def rescore_sweep(x):
    grid = x.spark.createDataFrame([("conservative", *ps.CONSERVATIVE), ("moderate", *ps.MODERATE), ("strict", 0.5, 0.5, 0.5)], "setting string, tau_a double, tau_s double, alpha_q double")
    s = ps.sweep(x.deep_global, x.scores, grid).join(x.clean_qrels, ["qid", "doc_id"], "left")
    return s.groupBy("setting").agg(F.count("*").alias("kept"), F.sum(F.when(F.col("rank") <= 10, F.coalesce("rel", F.lit(0))).otherwise(0)).alias("relevant_at_10"))


def _density(x, which: str, column: str, tau: float) -> DataFrame:
    return ps.spam_density(x.ranked(which), x.scores, tau, column).withColumn("depth", F.col("depth").cast("long"))


for _c in ("a", "b"):
    for _kind, _col, _tau in (("spam", "f_spam", 0.75), ("adult", "f_adult", 0.75)):
        query(
            f"SELECT DISTINCT rank AS depth, round(sum(bad) OVER w / sum(1) OVER w, 6) AS density FROM (SELECT rank, CASE WHEN {_col} >= {_tau}::DOUBLE THEN 1 ELSE 0 END AS bad FROM r{_c} LEFT JOIN scores USING (doc_id)) WINDOW w AS (ORDER BY rank)",
            f"{_kind}_density_{_c}",
        )(lambda x, c=_c, col=_col, tau=_tau: _density(x, c, col, tau))
    query(f"SELECT rank, round(avg(f_quality), 6) AS quality FROM r{_c} JOIN scores USING (doc_id) GROUP BY rank", f"quality_by_rank_{_c}")(
        lambda x, c=_c: ps.quality_by_rank(x.ranked(c), x.scores).withColumn("rank", F.col("rank").cast("long")))
for _kind, _col in (("spam", "f_spam"), ("adult", "f_adult")):
    query(
        " UNION ALL ".join(
            f"SELECT * FROM (SELECT '{c}' AS collection, qid, round(avg(CASE WHEN {_col} >= 0.75::DOUBLE THEN 1 ELSE 0 END), 6) AS density FROM r{c} LEFT JOIN scores USING (doc_id) GROUP BY qid ORDER BY density DESC, qid LIMIT 5)" for c in "ab"),
        f"densest_{_kind}",
    )(lambda x, col=_col: ps.densest(x.ranked("a"), x.scores, 0.75, col).select(F.lit("a").alias("collection"), "qid", "density").unionByName(
        ps.densest(x.ranked("b"), x.scores, 0.75, col).select(F.lit("b").alias("collection"), "qid", "density")))


@query("SELECT round(regr_intercept(quality, rank), 6) AS c0, round(regr_slope(quality, rank), 6) AS c1 FROM (SELECT rank, round(avg(f_quality), 6) AS quality FROM rb JOIN scores USING (doc_id) GROUP BY rank)")
def trend_linear(x):
    return ps.trend(ps.quality_by_rank(x.ranked("b"), x.scores), 1)


_DET = "({a} * ({e} * {i} - {f} * {h}) - {b} * ({d} * {i} - {f} * {g}) + {c} * ({d} * {h} - {e} * {g}))"


def _det(a, b, c, d, e, f, g, h, i) -> str:
    return _DET.format(a=a, b=b, c=c, d=d, e=e, f=f, g=g, h=h, i=i)


@query(
    "SELECT " + ", ".join(f"round({_det(*m)} / {_det('s0', 's1', 's2', 's1', 's2', 's3', 's2', 's3', 's4')}, {4 if k == 0 else 6}) AS c{k}" for k, m in enumerate((
        ("t0", "s1", "s2", "t1", "s2", "s3", "t2", "s3", "s4"), ("s0", "t0", "s2", "s1", "t1", "s3", "s2", "t2", "s4"), ("s0", "s1", "t0", "s1", "s2", "t1", "s2", "s3", "t2"))))
    + " FROM (SELECT count(*)::DOUBLE AS s0, sum(x) AS s1, sum(x * x) AS s2, sum(x * x * x) AS s3, sum(x * x * x * x) AS s4, sum(q) AS t0, sum(x * q) AS t1, sum(x * x * q) AS t2 FROM "
    "(SELECT rank::DOUBLE AS x, round(avg(f_quality), 6) AS q FROM ra JOIN scores USING (doc_id) GROUP BY rank))"
)
def trend_quadratic(x):
    return ps.trend(ps.quality_by_rank(x.ranked("a"), x.scores), 2)


# --- measures -------------------------------------------------------------------------------------------------------------

JUDGED = "(SELECT r.qid, r.doc_id, r.rank, coalesce(q.rel, 0) AS rel FROM {r} r LEFT JOIN {q} q ON q.qid = r.qid AND q.doc_id = r.doc_id)"
P = "SELECT qid, " + ", ".join(f"round(sum(CASE WHEN rank <= {k} AND rel > 0 THEN 1 ELSE 0 END) / {k}, 6) AS p{k}" for k in (5, 10, 30)) + " FROM (SELECT DISTINCT qid FROM hard) LEFT JOIN {j} USING (qid) GROUP BY qid"
PT = P.replace("FROM hard", "FROM topic")
J_RG, J_RF, J_MOD, J_CONS, J_MODF = (JUDGED.format(r=r, q=q) for r, q in (("rg", "rel"), ("rf", "rel"), ("mod", "cleanrel"), ("cons", "cleanrel"), ("modf", "cleanrel")))
J_BASE, J_BASEF = JUDGED.format(r="rg", q="cleanrel"), JUDGED.format(r="rf", q="cleanrel")
TOT = "(SELECT qid, count(*) AS r FROM rel GROUP BY qid)"


def _p(x, run: DataFrame, clean: bool = True) -> DataFrame:
    return measures.precision_at(run, x.clean_qrels if clean else x.qrels, queries=x.asked)


def _pt(x, run: DataFrame) -> DataFrame:
    return measures.precision_at(run, x.topic_qrels, queries=x.topic_ids)


query(P.format(j=J_RG), "precision_at")(lambda x: _p(x, x.run_global, False))
query(P.format(j=J_RF), "precision_at_fusion")(lambda x: _p(x, x.run_fusion, False))


@query(
    f"SELECT round(avg(a.p10), 6) AS old, round(avg(b.p10), 6) AS new, round((avg(b.p10) - avg(a.p10)) / nullif(avg(a.p10), 0), 6) AS gain FROM (SELECT avg(p10) AS p10 FROM ({P.format(j=J_BASE)})) a, (SELECT avg(p10) AS p10 FROM ({P.format(j=J_MOD)})) b"
)
def relative_gain(x):
    return measures.relative_gain(_p(x, x.run_global), _p(x, ps.postprocess(x.deep_global, x.scores, ps.MODERATE)), "p10")


@query(f"SELECT qid, coalesce(a.p10, 0) AS before, coalesce(b.p10, 0) AS after, round(coalesce(b.p10, 0) - coalesce(a.p10, 0), 6) AS change FROM ({P.format(j=J_BASE)}) a FULL JOIN ({P.format(j=J_MOD)}) b USING (qid) ORDER BY change DESC, qid LIMIT 10")
def most_improved(x):
    return measures.most_improved(_p(x, x.run_global), _p(x, ps.postprocess(x.deep_global, x.scores, ps.MODERATE)), "p10")


@query(f"SELECT t.qid, round(coalesce(s, 0) / r, 6) AS ap FROM {TOT} t LEFT JOIN (SELECT qid, sum(CASE WHEN rel > 0 THEN h / rank ELSE 0 END) AS s FROM (SELECT *, sum(rel) OVER (PARTITION BY qid ORDER BY rank) AS h FROM {J_RG}) GROUP BY qid) s USING (qid)")
def average_precision(x):
    return measures.average_precision(x.run_global, x.qrels)


@query(f"SELECT t.qid, round(coalesce(h, 0) / r, 6) AS rprec FROM {TOT} t LEFT JOIN (SELECT j.qid, count(*) AS h FROM {J_RG} j JOIN {TOT} t2 ON t2.qid = j.qid WHERE rank <= r AND rel > 0 GROUP BY j.qid) s USING (qid)")
def r_precision(x):
    return measures.r_precision(x.run_global, x.qrels)


@query(f"SELECT t.qid, round(coalesce(d, 0) / list_sum(list_transform(range(1, least(r, 10) + 1), lambda i: 1 / log2(i + 1))), 6) AS ndcg FROM {TOT} t LEFT JOIN (SELECT qid, sum(rel / log2(rank + 1)) AS d FROM {J_RG} WHERE rank <= 10 GROUP BY qid) s USING (qid)")
def ndcg(x):
    return measures.ndcg(x.run_global, x.qrels)


@query(f"SELECT t.qid, round(coalesce(1 / f, 0), 6) AS rr FROM {TOT} t LEFT JOIN (SELECT qid, min(rank) AS f FROM {J_RG} WHERE rel > 0 GROUP BY qid) s USING (qid)")
def reciprocal_rank(x):
    return measures.reciprocal_rank(x.run_global, x.qrels)


@query(f"SELECT t.qid, round(coalesce(h, 0) / r, 6) AS recall, CAST(coalesce(h, 0) > 0 AS INTEGER) AS success FROM {TOT} t LEFT JOIN (SELECT qid, count(*) AS h FROM {J_RG} WHERE rel > 0 AND rank <= 100 GROUP BY qid) s USING (qid)")
def recall_at(x):
    return measures.recall_at(x.run_global, x.qrels)


@query("SELECT sr.qid, round(coalesce(s, 0) / r, 6) AS sap FROM sr LEFT JOIN (SELECT qid, sum(w / rank * (1 + b)) AS s FROM (SELECT *, coalesce(sum(w) OVER (PARTITION BY qid ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b FROM sw) GROUP BY qid) x USING (qid)")
def sampled_map(x):
    return measures.sampled_map(x.run_vec, x.sample)


query("SELECT sr.qid, round(coalesce(s, 0) / cut, 6) AS srprec FROM sr LEFT JOIN (SELECT sw.qid, sum(w) AS s FROM sw JOIN sr ON sr.qid = sw.qid WHERE rank <= cut GROUP BY sw.qid) x USING (qid)", "sampled_rprec")(lambda x: measures.sampled_rprec(x.run_vec, x.sample))
query("SELECT qid, round(sum(CASE WHEN rank <= 30 THEN w ELSE 0 END) / 30, 6) AS sp FROM sw GROUP BY qid", "sampled_p30")(lambda x: measures.sampled_p(x.run_vec, x.sample))
query("SELECT sr.qid, round(coalesce(s, 0) / list_sum(list_transform(range(1, cut + 1), lambda i: 1 / log2(i + 1))), 6) AS sndcg FROM sr LEFT JOIN (SELECT qid, sum(w / log2(rank + 1)) AS s FROM sw GROUP BY qid) x USING (qid)", "sampled_ndcg")(lambda x: measures.sampled_ndcg(x.run_vec, x.sample))

_E = "(SELECT *, coalesce(sum(p) OVER (PARTITION BY qid ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b, sum(p) OVER (PARTITION BY qid) AS er FROM prior)"


def _expected(x, *cols: str) -> DataFrame:
    return measures.expected(x.run_vec, x.prior).select("qid", *cols)


query(f"SELECT qid, round(sum(CASE WHEN rank <= 5 THEN p ELSE 0 END) / 5, 6) AS ep5, round(sum(CASE WHEN rank <= 10 THEN p ELSE 0 END) / 10, 6) AS ep10 FROM {_E} GROUP BY qid", "expected_p")(lambda x: _expected(x, "ep5", "ep10"))
query(f"SELECT qid, round(sum(CASE WHEN rank <= cut THEN p ELSE 0 END) / max(cut), 6) AS erprec FROM (SELECT *, CAST(greatest(1, round(er)) AS INTEGER) AS cut FROM {_E}) GROUP BY qid", "expected_rprec")(lambda x: _expected(x, "erprec"))
query(f"SELECT qid, round(sum((p + p * b) / rank) / max(er), 6) AS eap FROM {_E} GROUP BY qid", "expected_map")(lambda x: _expected(x, "eap"))


@query(
    "SELECT qid, doc_id, effect, place FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY effect DESC, doc_id) AS place FROM (SELECT qid, doc_id, round(abs(coalesce(1 / a.rank, 0) - coalesce(1 / b.rank, 0)), 6) AS effect "
    "FROM rg a FULL JOIN rf b USING (qid, doc_id) WHERE (qid, doc_id) NOT IN (SELECT (qid, doc_id) FROM rel))) WHERE place <= 3"
)
def next_to_judge(x):
    return measures.next_to_judge(x.run_global, x.run_fusion, x.qrels, 3).withColumn("place", F.col("place").cast("long"))


def _wil(a: str, b: str, m: str) -> str:
    return (
        "(SELECT coalesce(CAST(sum(t) AS BIGINT), 0) AS n, coalesce(sum(mid * up), 0) AS w_plus, coalesce(sum(mid * (t - up)), 0) AS w_minus, coalesce(sum(t * t * t - t), 0) AS ties FROM (SELECT t, up, coalesce(sum(t) OVER (ORDER BY m ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + (t + 1) / 2 AS mid FROM "
        f"(SELECT abs(d) AS m, count(*) AS t, count(*) FILTER (d > 0) AS up FROM (SELECT round(coalesce(b.{m}, 0) - coalesce(a.{m}, 0), 6) AS d FROM ({a}) a FULL JOIN ({b}) b USING (qid)) WHERE d <> 0 GROUP BY 1)))"
    )


_ZP = (
    "SELECT {k}n, w_plus, w_minus, round(z, 6) AS z, round(least(1, 2 * exp(-z * z / 2) / sqrt(2 * pi()) * (0.319381530::DOUBLE * t - 0.356563782::DOUBLE * t ** 2 + 1.781477937::DOUBLE * t ** 3 - 1.821255978::DOUBLE * t ** 4 + 1.330274429::DOUBLE * t ** 5)), 5) AS p "
    "FROM (SELECT *, 1 / (1 + 0.2316419::DOUBLE * z) AS t FROM (SELECT *, CASE WHEN v > 0 THEN abs(w_plus - n * (n + 1) / 4) / sqrt(v) ELSE 0 END AS z FROM (SELECT *, n * (n + 1) * (2 * n + 1) / 24 - ties / 48 AS v FROM {w})))"
)
P_BASE, P_MOD, P_CONS, P_BASEF, P_MODF = (P.format(j=j) for j in (J_BASE, J_MOD, J_CONS, J_BASEF, J_MODF))


def _ap_sql(run: str, judged: str) -> str:
    return f"SELECT t.qid, round(coalesce(s, 0) / r, 6) AS ap FROM {TOT} t LEFT JOIN (SELECT qid, sum(CASE WHEN rel > 0 THEN h / rank ELSE 0 END) AS s FROM (SELECT *, sum(rel) OVER (PARTITION BY qid ORDER BY rank) AS h FROM {judged}) GROUP BY qid) s USING (qid)"


@query(f"SELECT n, w_plus, w_minus FROM {_wil(_ap_sql('rg', J_RG), _ap_sql('rf', J_RF), 'ap')}")
def wilcoxon_statistic(x):
    a, b = measures.average_precision(x.run_global, x.qrels), measures.average_precision(x.run_fusion, x.qrels)
    return measures.signed_ranks(a, b, "ap").select("n", "w_plus", "w_minus")


@query(_ZP.format(k="", w=_wil(_ap_sql("rg", J_RG), _ap_sql("rf", J_RF), "ap")))
def wilcoxon_p(x):
    a, b = measures.average_precision(x.run_global, x.qrels), measures.average_precision(x.run_fusion, x.qrels)
    return measures.wilcoxon(a, b, "ap")


@query("SELECT *, CASE WHEN p < 0.01 THEN '**' WHEN p < 0.05 THEN '*' ELSE '' END AS mark FROM (" + " UNION ALL ".join(
    _ZP.format(k=f"'{name}' AS run, ", w=_wil(a, b, "p10")) for name, a, b in (("global_conservative", P_BASE, P_CONS), ("global_moderate", P_BASE, P_MOD), ("fusion_moderate", P_BASEF, P_MODF))) + ")")
def compare_runs(x):
    base, fused = _p(x, x.run_global), _p(x, x.run_fusion)
    out = None
    for name, a, run, setting in (("global_conservative", base, x.deep_global, ps.CONSERVATIVE), ("global_moderate", base, x.deep_global, ps.MODERATE), ("fusion_moderate", fused, x.deep_fusion, ps.MODERATE)):
        row = measures.wilcoxon(a, _p(x, ps.postprocess(run, x.scores, setting)), "p10").select(F.lit(name).alias("run"), "*", measures.marks(F.col("p")).alias("mark"))
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{n}' AS run, round(avg(p5), 6) AS p5, round(avg(p10), 6) AS p10 FROM ({P.format(j=JUDGED.format(r=r, q='rel'))})" for n, r in (("bm25_global", "rg"), ("bm25_fusion", "rf"), ("ql_global", "rql"), ("ql_fusion", "rqf"))) + ")")
def table2_runs(x):
    out = None
    for name, run in (("bm25_global", x.run_global), ("bm25_fusion", x.run_fusion), ("ql_global", x.run("global", "ql")), ("ql_fusion", x.run("zscore", "ql"))):
        row = _p(x, run, False).agg(F.round(F.avg("p5"), 6).alias("p5"), F.round(F.avg("p10"), 6).alias("p10")).select(F.lit(name).alias("run"), "p5", "p10")
        out = row if out is None else out.unionByName(row)
    return out


J_T, J_TM = JUDGED.format(r="rt", q="trel"), JUDGED.format(r="rtm", q="trel")


@query("SELECT qid, term, qpos FROM topic")
def topic_queries(x):
    return x.topics.select("qid", "term", F.col("qpos").cast("long").alias("qpos"))


@query(f"SELECT 'base' AS run, * FROM ({PT.format(j=J_T)}) UNION ALL SELECT 'moderate', * FROM ({PT.format(j=J_TM)})")
def topic_precision(x):
    a, b = _pt(x, x.topic_run), _pt(x, ps.postprocess(x.topic_deep, x.all_scores, ps.MODERATE))
    return a.select(F.lit("base").alias("run"), "*").unionByName(b.select(F.lit("moderate").alias("run"), "*"))


@query(f"SELECT qid, a.p10 AS before, b.p10 AS after, round(b.p10 - a.p10, 6) AS change FROM ({PT.format(j=J_T)}) a JOIN ({PT.format(j=J_TM)}) b USING (qid) ORDER BY change DESC, qid LIMIT 10")
def topic_most_improved(x):
    return measures.most_improved(_pt(x, x.topic_run), _pt(x, ps.postprocess(x.topic_deep, x.all_scores, ps.MODERATE)), "p10")


@query(_ZP.format(k="", w=_wil(PT.format(j=J_T), PT.format(j=J_TM), "p10")))
def topic_wilcoxon(x):
    return measures.wilcoxon(_pt(x, x.topic_run), _pt(x, ps.postprocess(x.topic_deep, x.all_scores, ps.MODERATE)), "p10")


# --- the pruning experiment: four runs on English pages at the published threshold -----------------------------------------------

RUNS4 = ("bm25", "ql", "mrf", "mrf_pruned")


def _of_runs(x, f: Callable[[DataFrame], DataFrame]) -> DataFrame:
    out = None
    for name, run in x.phrase_runs().items():
        rows = f(run).select(F.lit(name).alias("run"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


def _each(sql_of_run: str) -> str:
    return " UNION ALL ".join("SELECT '{r}' AS run, * FROM ({s})".format(r=r, s=sql_of_run.replace("@", f"(SELECT * FROM eruns WHERE run = '{r}')").replace("#", f"run = '{r}'")) for r in RUNS4)


_EJ = JUDGED.format(r="@", q="rel")


@query(_each("SELECT qid, docno, score, rank FROM eruns WHERE # AND rank <= 100"))
def table5_runs(x):
    return _of_runs(x, lambda r: r.where("rank <= 100").select("qid", "docno", "score", F.col("rank").cast("long").alias("rank")))


@query(_each(f"SELECT round(avg(p5), 6) AS p5, round(avg(p10), 6) AS p10, round(avg(p30), 6) AS p30 FROM ({P.format(j=_EJ)})"))
def table5_exact(x):
    return _of_runs(x, lambda r: measures.precision_at(r, x.qrels, queries=x.asked).agg(*[F.round(F.avg(c), 6).alias(c) for c in ("p5", "p10", "p30")]))


@query(_each(
    "SELECT round(avg(sap), 6) AS sap, round(avg(srprec), 6) AS srprec, round(avg(sndcg), 6) AS sndcg FROM (SELECT r.qid, round(coalesce(a, 0) / r, 6) AS sap, round(coalesce(c, 0) / cut, 6) AS srprec, "
    "round(coalesce(d, 0) / list_sum(list_transform(range(1, cut + 1), lambda i: 1 / log2(i + 1))), 6) AS sndcg FROM esr r LEFT JOIN (SELECT qid, sum(w / rank * (1 + b)) AS a, sum(CASE WHEN rank <= cut THEN w ELSE 0 END) AS c, sum(w / log2(rank + 1)) AS d "
    "FROM (SELECT *, coalesce(sum(w) OVER (PARTITION BY qid ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b FROM esw WHERE #) JOIN esr USING (qid) GROUP BY qid) x ON x.qid = r.qid)"
))
def table5_sampled(x):
    """Sampled average precision, R-precision and gain of the four runs, from a sample of their pool."""
    s = x.phrase_sample

    def of(run):
        each = measures.sampled_map(run, s).join(measures.sampled_rprec(run, s), "qid").join(measures.sampled_ndcg(run, s), "qid")
        return each.agg(*[F.round(F.avg(c), 6).alias(c) for c in ("sap", "srprec", "sndcg")])

    return _of_runs(x, of)


@query(_each(
    "SELECT round(avg(ep5), 6) AS ep5, round(avg(ep10), 6) AS ep10, round(avg(eap), 6) AS eap FROM (SELECT qid, round(sum(CASE WHEN rank <= 5 THEN p ELSE 0 END) / 5, 6) AS ep5, round(sum(CASE WHEN rank <= 10 THEN p ELSE 0 END) / 10, 6) AS ep10, "
    "round(CASE WHEN max(er) > 0 THEN sum((p + p * b) / rank) / max(er) END, 6) AS eap FROM (SELECT *, coalesce(sum(p) OVER (PARTITION BY qid ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b, sum(p) OVER (PARTITION BY qid) AS er FROM epr WHERE #) GROUP BY qid)"
))
def table5_expected(x):
    return _of_runs(x, lambda r: measures.expected(r, measures.relevance_prior(r, x.phrase_sample)).agg(*[F.round(F.avg(c), 6).alias(c) for c in ("ep5", "ep10", "eap")]))


@query(_ZP.format(k="", w=_wil(*(P.format(j=_EJ.replace("@", f"(SELECT * FROM eruns WHERE run = '{r}')")) for r in ("mrf", "mrf_pruned")), "p10")))
def table5_wilcoxon(x):
    """The pruned phrase model against the full one."""
    runs = x.phrase_runs()
    return measures.wilcoxon(*(measures.precision_at(runs[r], x.qrels, queries=x.asked) for r in ("mrf", "mrf_pruned")), "p10")


# --- learned scorers ---------------------------------------------------------------------------------------------------------


@query()
def toxic_model(x):
    return ps.predict_toxic(ps.fit_toxic(x.docs, x.table("labels")), ps.toxic_features(x.docs, x.table("labels")))


@query()
def learned_rerank(x):
    model = ps.fit_reranker(x.topic_run, x.all_scores, x.topic_qrels)
    return ps.rerank(model, x.topic_run, x.all_scores, 10)


@query()
def learned_prior(x):
    """Expected values where the unjudged have a model's chance."""
    p = measures.learned_prior(measures.fit_relevance_prior(x.run_vec, x.sample), x.run_vec, x.sample)
    return measures.expected(x.run_vec, p).select("qid", "ep5", "ep10", "eap")


@query(
    "SELECT q.doc_id AS qid, d.doc_id AS doc_id, 1 AS rel FROM (SELECT doc_id, md5(text) AS h, lang FROM documents) q JOIN (SELECT doc_id, md5(text) AS h FROM documents) d ON q.h = d.h AND q.doc_id <> d.doc_id"
)
def qrels_copies(x):
    """Judgements from exact copies: a probe's copies are what it should find."""
    h = x.docs.select("doc_id", F.md5(F.col("text").cast("binary")).alias("h"))
    a, b = h.withColumnRenamed("doc_id", "qid"), h
    return a.join(b, "h").where("qid <> doc_id").select("qid", "doc_id", F.lit(1).alias("rel"))


@query("SELECT CAST(count(*) AS BIGINT) AS postings_read, count(DISTINCT docno) AS docs_scored FROM hard JOIN post USING (term)")
def work_counters(x):
    """What a query batch reads: counted by an observation while the hits are ranked."""
    got, seen = measures.counted(search.fetch(x.index.postings.select("term", "docno"), x.hard), "fetch")
    docs = got.agg(F.countDistinct("docno").alias("n")).first()["n"]
    return x.spark.createDataFrame([(seen.get["rows"], docs)], "postings_read long, docs_scored long")
