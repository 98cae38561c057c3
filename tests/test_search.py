import itertools
import math

import pytest
from pyspark.sql import functions as F

from strandex.fixtures import Fixtures
from strandex.operators import measures as m
from strandex.operators import merge, search
from strandex.operators import pagescores as ps


def value(spark, column):
    return spark.range(1).select(column.alias("v")).first().v


def test_worked_scores(spark):
    got = value(spark, search.bm25_part(*(F.lit(x).cast("double") for x in (2, 100, 10, 100, 2, 1))))
    assert got == pytest.approx(1.777925, abs=1e-6)
    q = spark.createDataFrame([(1, "t", 1)], "qid int, term string, qtf int")
    post = spark.createDataFrame([("t", 1, 2)], "term string, docno long, tf long")
    lengths = spark.createDataFrame([(1, 100)], "docno long, dl long")
    stats = spark.createDataFrame([(10, 10000, 100.0)], "n long, c long, avgdl double")
    terms = spark.createDataFrame([("t", 1, 10)], "term string, df long, cf long")
    for form in ("sparse", "dense"):
        assert search.query_likelihood(q, post, lengths, stats, terms, form=form).first().score == pytest.approx(-5.904453, abs=1e-6)
    a, b = F.array(*map(F.lit, (1, 5, 9))), F.array(*map(F.lit, (2, 10, 20)))
    assert value(spark, search.ordered_count(a, b)) == 2 and value(spark, search.near_count(a, b)) == 3


def test_fusion_policy(spark):
    runs = spark.createDataFrame([(1, 0, d, s) for d, s in ((1, 3.0), (2, 2.0), (3, 1.0))] + [(1, 1, 4, 9.0)] + [(1, 2, 5, 4.0), (1, 2, 6, 4.0)], "qid int, seg int, docno long, score double")
    z = {r.docno: r.zscore for r in merge.fuse_zscore(runs, 10).collect()}
    assert z == {1: 1, 2: 0, 3: -1, 4: 0, 5: 0, 6: 0}
    assert merge.fuse_zscore(runs, 10, "drop").count() == 3


def test_rescore_edges(spark):
    run = spark.createDataFrame([(1, d, d, s) for d, s in ((1, 10.0), (2, 10.0), (3, 10.0), (4, -10.0), (5, 10.0))], "qid int, docno long, doc_id long, score double")
    scores = spark.createDataFrame([(1, 0.0, 0.0, 0.5), (2, 0.8, 0.0, 0.5), (3, 0.9, 0.0, 0.5), (4, 0.0, 0.0, 0.5)], "doc_id long, f_spam double, f_adult double, f_quality double")
    got = {r.doc_id: r.score for r in ps.rescore(run, scores, *ps.CONSERVATIVE).collect()}
    assert got == pytest.approx({1: 9.330330, 2: 9.330330, 4: -9.330330, 5: 10.0}, abs=1e-6)
    got = {r.doc_id: r.score for r in ps.rescore(run, scores, *ps.MODERATE).collect()}
    assert got == pytest.approx({1: 8.408964, 4: -8.408964, 5: 10.0}, abs=1e-6)
    assert set(r.doc_id for r in ps.rescore(run, scores, *ps.MODERATE, missing="drop").collect()) == {1, 4}
    assert {r.doc_id: r.score for r in ps.rescore(run, scores, 2, 2, 0).collect()} == {r.doc_id: r.score for r in run.collect()}
    assert ps.rescore(run, scores, *ps.MODERATE, keep_filtered=True).count() == 5


def rows(spark, data, schema):
    return spark.createDataFrame(data, schema)


def test_worked_measures(spark):
    run = rows(spark, [(1, d, d) for d in (1, 2, 3, 4)], "qid int, doc_id long, rank int")
    qrels = rows(spark, [(1, 1, 1), (1, 3, 1), (1, 4, 1)], "qid int, doc_id long, rel int")
    assert m.average_precision(run, qrels).first().ap == pytest.approx(0.805556, abs=1e-6)
    sample = rows(spark, [(1, 1, 1, 1.0), (1, 2, 0, 1.0), (1, 3, 1, 0.5)], "qid int, doc_id long, rel int, incl_prob double")
    assert m.sampled_total(sample).first().r == 3 and m.sampled_map(run, sample).first().sap == pytest.approx(0.777778, abs=1e-6)
    full = rows(spark, [(1, 1, 1, 1.0), (1, 2, 0, 1.0), (1, 3, 1, 1.0), (1, 4, 1, 1.0)], "qid int, doc_id long, rel int, incl_prob double")
    assert m.sampled_map(run, full).first().sap == pytest.approx(0.805556, abs=1e-6)
    prob = rows(spark, [(1, 1, 0.5), (1, 2, 1.0), (1, 3, 0.0)], "qid int, doc_id long, p double")
    assert m.expected(run, prob).first().eap == pytest.approx(0.833333, abs=1e-6)


def test_signed_ranks(spark):
    a = rows(spark, [(i, 0.0) for i in range(5)], "qid int, x double")
    b = rows(spark, list(enumerate((1.0, 2.0, -3.0, 4.0, 0.0))), "qid int, x double")
    r = m.signed_ranks(a, b, "x").first()
    assert (r.n, r.w_plus, r.w_minus) == (4, 7, 3)
    assert m.wilcoxon_exact(4, 3) == 0.625
    for n in (1, 3, 6, 9):
        sums = [sum(r for r, s in zip(range(1, n + 1), signs) if s) for signs in itertools.product((0, 1), repeat=n)]
        for w in range(n * (n + 1) // 4 + 1):
            assert m.wilcoxon_exact(n, w) == pytest.approx(min(1, 2 * sum(x <= w for x in sums) / 2**n))
    for z in (0.0, 0.5, 1.96, 3.0):
        assert value(spark, m.normal_tail(F.lit(z))) == pytest.approx(math.erfc(z / math.sqrt(2)) / 2, abs=1e-6)


def test_no_queries_give_no_hits(spark, tiny):
    from strandex.fixtures import Fixtures

    x = Fixtures(spark, tiny)
    q = x.rare_terms(judged=False).limit(0)
    post = x.index.postings
    rows = post.select("term", "docno", "tf")
    runs = [
        x.bm25(q), search.query_likelihood(q, rows, x.index.lengths, x.stats, x.index.terms), search.term_at_a_time(q, rows, x.index.lengths, x.stats, x.index.terms),
        search.document_at_a_time(q, rows, x.index.lengths, x.stats, x.index.terms, 5), search.scan(q, x.docs), search.mrf(search.cliques(q), post, x.index.lengths, x.stats),
        search.mrf_bm25(search.cliques(q), post, x.index.lengths, x.stats), search.bm25(q, search.only_terms(post, q), x.index.lengths, x.stats, x.index.terms),
    ]
    assert [r.count() for r in runs] == [0] * len(runs)


def test_document_at_a_time_equals_bm25(spark, tiny):
    from strandex.fixtures import Fixtures

    x = Fixtures(spark, tiny)
    q = x.rare_terms(judged=False)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "5")
    try:
        got = search.document_at_a_time(q, x.index.postings.select("term", "docno", "tf"), x.index.lengths, x.stats, x.index.terms, 4, segments=3)
        assert sorted(map(tuple, search.top_k(got, 4).select("qid", "docno", "score").collect())) == sorted(map(tuple, search.top_k(x.bm25(q), 4).select("qid", "docno", "score").collect()))
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_near_counts_against_brute_force(spark):
    import random

    rng = random.Random(1)
    rows = [(sorted(rng.sample(range(200), rng.randint(0, 40))), sorted(rng.sample(range(200), rng.randint(0, 40)))) for _ in range(60)]
    got = spark.createDataFrame(rows, "a array<int>, b array<int>").select("a", "b", search.near_count(F.col("a"), F.col("b")).alias("n"), search.ordered_count(F.col("a"), F.col("b")).alias("o")).collect()
    for r in got:
        assert r.n == sum(any(abs(p - q) < 8 and p != q for q in r.b) for p in r.a) and r.o == sum(p + 1 in r.b for p in r.a)


def test_pruning_by_query_and_sparing_one(spark):
    q = spark.createDataFrame([(1, 0, "the", 1), (1, 1, "cat", 1), (2, 0, "the", 1), (2, 1, "of", 1)], "qid int, qpos int, term string, qtf int")
    terms = spark.createDataFrame([("the", 95), ("of", 90), ("cat", 5)], "term string, df long")
    n = spark.createDataFrame([(100,)], "n long")
    c = search.cliques(q)
    left = lambda df: sorted((r.qid, r.kind, r.a, r.b or "") for r in df.collect())
    assert left(search.prune_cliques(c, terms, n)) == [(1, "term", "cat", "")]
    assert left(search.prune_cliques(c, terms, n, keep_one=True)) == [(1, "term", "cat", ""), (2, "term", "of", "")]
    by_query = spark.createDataFrame([(1, 0.0), (2, 0.08)], "qid int, threshold double")
    assert left(search.prune_cliques(c, terms, n, by_query)) == sorted(left(c.where("qid = 1")) + [(2, "term", "of", "")])
    assert left(search.prune_cliques(c, terms, n, scope="pairs")) == sorted(left(c.where("kind = 'term'")))


def test_phrase_model_on_bm25(spark):
    """A query of one term scores as bm25 times the weight of single terms; a phrase adds to it."""
    post = spark.createDataFrame([("a", 1, 2, [0, 5], 9), ("b", 1, 1, [1], 9), ("a", 2, 1, [3], 4)], "term string, docno long, tf long, positions array<int>, dl long")
    lengths = spark.createDataFrame([(1, 9), (2, 4), (3, 7)], "docno long, dl long")
    stats = spark.createDataFrame([(3, 20, 20 / 3)], "n long, c long, avgdl double")
    terms = spark.createDataFrame([("a", 2, 3), ("b", 1, 1)], "term string, df long, cf long")
    one = spark.createDataFrame([(1, 0, "a", 1)], "qid int, qpos int, term string, qtf int")
    plain = {r.docno: r.score for r in search.bm25(one, post, lengths, stats, terms).collect()}
    got = {r.docno: r.score for r in search.mrf_bm25(search.cliques(one), post, lengths, stats).collect()}
    assert got == pytest.approx({k: 0.82 * v for k, v in plain.items()}, abs=2e-6)
    two = spark.createDataFrame([(1, 0, "a", 1), (1, 1, "b", 1)], "qid int, qpos int, term string, qtf int")
    more = {r.docno: r.score for r in search.mrf_bm25(search.cliques(two), post, lengths, stats).collect()}
    assert more[1] > got[1] and more[2] == got[2]


def test_means_are_over_all_queries(spark):
    asked = spark.createDataFrame([(1,), (2,)], "qid int")
    run = rows(spark, [(1, 7, 1)], "qid int, doc_id long, rank int")
    qrels = rows(spark, [(1, 7, 1), (2, 8, 1)], "qid int, doc_id long, rel int")
    got = {r.qid: r.p5 for r in m.precision_at(run, qrels, queries=asked).collect()}
    assert got == {1: 0.2, 2: 0.0}
    emptied = m.precision_at(run.limit(0), qrels, queries=asked)
    assert m.relative_gain(m.precision_at(run, qrels, queries=asked), emptied, "p5").first().gain == -1


def test_exact_signed_rank_mode_and_marks(spark):
    a = rows(spark, [(i, 0.0) for i in range(12)], "qid int, x double")
    b = rows(spark, [(i, float(i + 1)) for i in range(12)], "qid int, x double")
    assert m.wilcoxon(a, b, "x", m.EXACT_UP_TO).first().p == round(2 / 2**12, 5)
    assert m.wilcoxon(a, b, "x").first().p > 0.002
    got = spark.createDataFrame([(0.005,), (0.03,), (0.2,)], "p double").select(m.marks(F.col("p")).alias("m")).collect()
    assert [r.m for r in got] == ["**", "*", ""]


def test_scores_out_of_range_fail(spark):
    good = spark.createDataFrame([(1, 0.0, 1.0, 0.5)], "doc_id long, f_spam double, f_adult double, f_quality double")
    assert ps.page_scores(good).first().f_quality == 0.5
    for odd in ((1, 0.0, 1.2, 0.5), (1, None, 1.0, 0.5), (1, float("nan"), 1.0, 0.5)):
        with pytest.raises(Exception, match="outside"):
            ps.page_scores(spark.createDataFrame([odd], good.schema)).collect()


def test_scores_learn_nothing_from_judged_pages(spark, tiny):
    from strandex.fixtures import Fixtures
    from strandex.session import table

    x = Fixtures(spark, tiny)
    labels = table(spark, tiny, "labels")
    turned = labels.withColumn("quality", F.when(ps.held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality")))
    turned = turned.withColumn("toxic", F.when(ps.held_out(F.col("doc_id")), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    a, b = (sorted(map(tuple, ps.learned_scores(x.docs, y).collect())) for y in (labels, turned))
    assert a == b and len(a) == x.docs.count()
    judged = {r.doc_id for r in x.topic_qrels.collect()}
    assert judged <= {r.doc_id for r in labels.where(ps.held_out(F.col("doc_id"))).collect()}


def test_local_statistics_differ_and_plans_prune(spark, tiny):
    from strandex.fixtures import Fixtures

    x = Fixtures(spark, tiny)
    q = x.rare_terms(judged=False)
    whole = search.top_k(x.bm25(q), 5)
    plan = whole._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in plan and "CartesianProduct" not in plan and "BatchEvalPython" not in plan
    pushed = search.fetch(x.index.postings, q.select("qid", "term", "qtf"), push=True)
    assert "PushedFilters: [In(term" in pushed._jdf.queryExecution().executedPlan().toString()


def test_ranking_needs_no_join_with_lengths(spark, tiny):
    from strandex.fixtures import Fixtures

    x = Fixtures(spark, tiny)
    q = x.rare_terms(judged=False)
    scored = x.bm25(q)
    assert "lengths" not in scored._jdf.queryExecution().optimizedPlan().toString() and "docno, dl" not in str(scored.columns)
    joined = search.bm25(q, x.index.postings.select("term", "docno", "tf"), x.index.lengths, x.stats, x.index.terms)
    assert sorted(map(tuple, scored.collect())) == sorted(map(tuple, joined.collect()))


def _long_segments(spark):
    """One query over two segments of 2,500 and 2,100 hits."""
    hits = spark.range(4600).select(F.lit(1).alias("qid"), F.when(F.col("id") < 2500, 0).otherwise(1).alias("seg"), F.col("id").alias("docno"), (F.col("id") * F.col("id") / 1000).alias("score"))
    return hits


def test_fusion_moments_are_of_all_hits(spark):
    from types import SimpleNamespace

    from strandex import catalog

    got = catalog.fusion_moments(SimpleNamespace(segment_run=lambda model, scope: _long_segments(spark))).collect()
    assert sorted((r.seg, r.hits, r["mean"], r.variance) for r in got) == [(0, 2500, 0, 1), (1, 2100, 0, 1)]


def test_fusion_cuts_no_hits_before_its_moments(spark):
    rows_of = lambda df: sorted((r.docno, r.zscore) for r in df.collect())
    runs = _long_segments(spark)
    assert rows_of(merge.broker(lambda: runs, "zscore", 10, 2000)) == rows_of(merge.fuse_zscore(runs, 10))
    assert merge.broker(lambda: runs, "raw", 2050, 2000).count() == 2050


def test_near_copies_of_common_shingles_are_pairs(spark):
    """25 texts that share all shingles but one: each of their shingles is in more than 20 documents."""
    import random

    from strandex.operators.copies import near_pairs

    rng = random.Random(3)
    base = [f"w{i}" for i in range(60)]
    texts = [" ".join(base[:50])] * 3 + [" ".join(base[:40] + [f"x{i}"]) for i in range(22)]
    texts += [" ".join(rng.choice(base) for _ in range(rng.randint(0, 30))) for _ in range(15)] + ["", " a b c d", " a b c d", "A b c d e", "a b c d e", None]
    texts += [" ".join(base[i : i + 30]) for i in range(0, 30, 3)]

    def s(t):
        import re

        w = re.split(r"\s+", t or "")
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}

    sets = [s(t) for t in texts]
    want = {(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets)) if sets[i] and sets[j] and 2 * len(sets[i] & sets[j]) >= len(sets[i] | sets[j])}
    got = near_pairs(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert len(got) == len(want) and {(r.a, r.b) for r in got} == want and len(want) > 300


def test_a_small_kept_table_is_computed_by_all_tasks(spark, tiny):
    x = Fixtures(spark, tiny)
    rows = x.kept("by-task", lambda: spark.range(0, 40, 1, 4).select(F.spark_partition_id().alias("task")))
    assert rows.distinct().count() == 4 and len(rows.inputFiles()) == 1


def test_passages_are_found_by_their_rarest_word_or_else_by_comparison(spark, tiny):
    x = Fixtures(spark, tiny)
    text = x.docs.where("length(text) > 100").orderBy("docno").first()["text"]
    passages = [(1, text[7:90]), (2, text[10:13]), (3, "none of these wordsnowhere stand there"), (4, text[:60] + "\x00"), (5, "")]
    given = spark.createDataFrame(passages, "qid long, passage string")
    got = sorted(map(tuple, x.holding(given).collect()))
    want = sorted((q, d["docno"], d["doc_id"]) for d in x.docs.collect() for q, p in passages if p in d["text"])
    assert got == want and {q for q, *_ in got} == {1, 2, 5}


def test_a_fusion_run_builds_the_segments_only(spark, tiny):
    from strandex.session import clear_scratch
    from strandex.sources import store

    clear_scratch(spark)
    x = Fixtures(spark, tiny)
    assert x.run_fusion.count() > 0 and store.are_built(spark, tiny) and not store.is_built(spark, tiny)
    from_segments = sorted(map(tuple, x.hard.collect()))
    clear_scratch(spark)
    y = Fixtures(spark, tiny)
    y.index
    assert sorted(map(tuple, y.hard.collect())) == from_segments


def test_a_clique_of_several_queries_is_matched_once(spark, tiny):
    x = Fixtures(spark, tiny)
    c = spark.createDataFrame([(q, "ordered", "of", "the") for q in (1, 2, 3)] + [(1, "term", "the", None), (2, "term", "the", None)], "qid long, kind string, a string, b string")
    hits = search.clique_hits(c, x.index.postings)
    assert hits.count() == hits.select("kind", "a", "b", "docno").distinct().count() > 0
    each = {r["qid"]: r["n"] for r in search.clique_matches(c, x.index.postings).groupBy("qid").count().withColumnRenamed("count", "n").collect()}
    assert each[1] == each[2] == hits.count() > each[3] > 0
