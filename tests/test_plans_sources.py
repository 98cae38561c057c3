import pytest
from pyspark.sql import functions as F

from strandex.fixtures import Fixtures
from strandex.operators import index as ix
from strandex.plans import plan as pl
from strandex.session import scratch_path
from strandex.sources import rawpostings, store


def facts(**kw):
    return pl.Facts(**{"docs": 10, "longest_list": 5, "query_terms": 3, "lengths_rows": 10} | kw)


def test_rewrites():
    assert pl.rewrite(pl.BuildPlan(), facts()).variant == "sorted"
    hot = pl.rewrite(pl.BuildPlan(), facts(longest_list=10**9))
    assert (hot.variant, hot.df_source) == ("blocked", "none")
    p = pl.rewrite(pl.SearchPlan(threshold=0.1, k=10), facts(query_terms=10**6))
    assert (p.positional, p.threshold, p.push_terms, p.depth) == (False, None, False, 10)
    q = pl.rewrite(pl.SearchPlan("mrf", threshold=0.1, settings=(0.9, 0.9, 0.1)), facts())
    assert (q.positional, q.threshold, q.push_terms, q.depth) == (True, 0.1, True, 2000) and "threshold=0.1" in pl.explain(q)


@pytest.mark.parametrize("model", ["bm25", "ql", "mrf"])
def test_plans_run(spark, tiny, model):
    x = Fixtures(spark, tiny)
    q = x.rare_terms(judged=False)
    plan = pl.rewrite(pl.SearchPlan(model, threshold=0.05, k=5, settings=(0.75, 0.75, 0.25)), facts())
    hits = pl.run(plan, x.index, q, x.scores)
    assert 0 < hits.where("rank = 1").count() <= q.select("qid").distinct().count() and hits.agg(F.max("rank")).first()[0] <= 5


def test_pruning_limits(spark, tiny):
    x = Fixtures(spark, tiny)
    q = x.rare_terms(judged=False)
    full = {tuple(r) for r in pl.run(pl.SearchPlan("mrf"), x.index, q).collect()}
    assert {tuple(r) for r in pl.run(pl.SearchPlan("mrf", threshold=0.0), x.index, q).collect()} == full
    assert pl.run(pl.SearchPlan("mrf", threshold=1e9), x.index, q).count() == 0


def test_raw_postings_seek(spark, tiny):
    x = Fixtures(spark, tiny)
    packed = ix.build_sorted(x.docs, "join", block=4)
    path = scratch_path(spark, "raw")
    rawpostings.write_lists(packed, path)
    back = rawpostings.read_lists(spark, path)
    assert back.count() == packed.count()
    assert back.where("term = 'the'").count() > 1  # a list of several blocks comes back whole
    some = back.where(F.col("term").isin("the", "of", "nowhere"))
    assert {r.term for r in some.collect()} == {"of", "the"}
    want = {r.docno for r in x.index.postings.where("term = 'the'").collect()}
    assert {r.docno for r in ix.decode_lists(back.where("term = 'the'")).collect()} == want


def test_raw_postings_open_only_what_is_asked_for(spark, tiny, monkeypatch):
    x = Fixtures(spark, tiny)
    path = scratch_path(spark, "raw")
    rawpostings.write_lists(ix.build_sorted(x.docs, n=2), f"file://{path}")
    reads = []

    class Counting:
        def __init__(self, f):
            self.f = f

        def __enter__(self):
            return self

        def __exit__(self, *_):
            self.f.close()

        def seek(self, at):
            self.f.seek(at)

        def read(self, n):
            reads.append(n)
            return self.f.read(n)

    store_of = rawpostings.file_system

    class Store:
        def __init__(self, path):
            self.real, self.root = store_of(path)

        def __getattr__(self, name):
            return getattr(self.real, name)

        def open_input_file(self, p):
            return Counting(self.real.open_input_file(p))

    names = rawpostings.file_names(path)
    whole = sum(rawpostings.directory_of(path, n).num_rows for n in names)
    want = {n: rawpostings.directory_of(path, n, ("the",)) for n in names}
    monkeypatch.setattr(rawpostings, "directory_of", lambda p, n, terms: want[n])
    monkeypatch.setattr(rawpostings, "file_system", lambda p: (s := Store(p), s.root))
    got = [b for n in names for b in rawpostings.read_blocks(path, n, ("the",))]
    assert sum(b.num_rows for b in got) == len(reads) == 1 < whole


def test_directory_rows_are_numbers_in_files(spark, tiny):
    x = Fixtures(spark, tiny)
    d = store.build_directory(spark, x.index.path)
    per_file = d.groupBy("file_path").agg(F.sum("rows").alias("n"), F.max(F.col("first_row") + F.col("rows")).alias("last"), F.min("first_row").alias("first")).collect()
    assert all(r.n == r.last and r.first == 0 for r in per_file)
    some = spark.createDataFrame([("the",), ("of",)], "term string")
    got = store.read_by_directory(spark, d, some)
    assert sorted(map(tuple, got.select("term", "docno").collect())) == sorted(map(tuple, x.index.postings.where("term in ('the', 'of')").select("term", "docno").collect()))


def test_segments_are_built_apart(spark, tiny):
    x = Fixtures(spark, tiny)
    one = x.segments.alone(2)
    mine = x.docs.where("(docno - 1) % 10 = 2")
    from strandex.operators import analysis as an

    assert sorted(map(tuple, one.terms.collect())) == sorted(map(tuple, an.term_statistics(an.term_frequencies(an.tokens(mine))).collect()))
    assert one.lengths.count() == mine.count() == one.stats.first()["n"]
    assert x.segments.stats.count() == 10 and x.segments.postings.count() == x.index.postings.count()


def test_few_and_many_terms_give_the_same_hits(spark, tiny):
    """What is told to the scan and what isn't; and a query set past the size that is broadcast."""
    from strandex.operators import search

    x = Fixtures(spark, tiny)
    q = x.rare_terms(judged=False)
    want = sorted(map(tuple, x.bm25(q).collect()))
    assert want
    for most in (2, 1000):
        pushed = search.only_terms(x.index.postings, q, most).select("term", "docno", "tf", "dl")
        assert sorted(map(tuple, x.bm25(q, postings=pushed).collect())) == want
    search.BROADCAST_ROWS = 1
    try:
        assert sorted(map(tuple, x.bm25(q).collect())) == want
    finally:
        search.BROADCAST_ROWS = 1_000_000


def test_exchange_formats_and_schema(spark):
    run = spark.createDataFrame([(1, 7, 1, 2.5), (1, 9, 2, -1.25)], "qid long, doc_id long, rank int, score double")
    path = scratch_path(spark, "run")
    store.write_run(run, path, "tag")
    assert sorted((r.qid, r.doc_id, r["rank"], r.score) for r in store.read_run(spark, path).collect()) == [(1, 7, 1, 2.5), (1, 9, 2, -1.25)]
    qrels = spark.createDataFrame([(1, 7, 1)], "qid long, doc_id long, rel int")
    path = scratch_path(spark, "qrels")
    store.write_qrels(qrels, path)
    assert [tuple(r) for r in store.read_qrels(spark, path).collect()] == [(1, 7, 1)]
    with pytest.raises(ValueError, match="docno"):
        store.check_schema(spark.createDataFrame([("a",)], "term string"), store.POSTINGS)


def test_export_and_directory_agree(spark, tiny):
    x = Fixtures(spark, tiny)
    copy = store.export_index(x.index, scratch_path(spark, "copy"))
    assert copy.postings.count() == x.index.postings.count()
    d = store.build_directory(spark, x.index.path)
    terms = spark.createDataFrame([("the",)], "term string")
    assert store.read_by_directory(spark, d, terms).where("term = 'the'").count() == x.index.postings.where("term = 'the'").count()
    assert store.read_by_directory(spark, d, terms.where("false")).count() == 0


def test_scratch_is_cleared_and_an_index_built_again(spark, tiny):
    import os

    from strandex.session import clear_scratch, scratch_paths

    old = Fixtures(spark, tiny).index.path
    assert old in scratch_paths(spark) and os.path.exists(old)
    clear_scratch(spark)
    assert not os.path.exists(old)
    again = Fixtures(spark, tiny).index
    assert again.path != old and again.postings.count() > 0


def test_sql_reads_lists_and_packs_them(spark, tiny):
    from strandex.functions.registered import golomb_list, register_functions

    x = Fixtures(spark, tiny)
    register_functions(spark)
    path = x.raw_path
    got = spark.sql(f"SELECT * FROM read_list('{path}', 'the')").collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, x.index.postings.where("term = 'the'").select("docno", "tf").collect()))
    assert spark.sql(f"SELECT * FROM read_list('{path}', 'nowhere')").count() == 0
    n = x.docs.count()
    some = x.index.postings.where("term in ('the', 'of')").repartition(4)
    packed = {r.term: r.p for r in some.groupBy("term").agg(golomb_list(n)(F.col("docno"), F.col("tf")).alias("p")).collect()}
    want = {r.term: r.payload for r in rawpostings.read_lists(spark, path).where("term in ('the', 'of')").collect()}
    assert {k: bytes(v) for k, v in packed.items()} == {k: bytes(v) for k, v in want.items()}
