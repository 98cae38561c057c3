import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from strandex.functions.porter import stem
from strandex.operators import analysis as an
from strandex.operators import index as ix


def docs(spark):
    texts = ["a b a c", "b", "c a", "", "ä ß 7 a A"]
    return spark.createDataFrame([(i + 1, t) for i, t in enumerate(texts)], "docno long, text string")


def lists(df):
    return sorted(tuple(r) for r in df.collect())


def test_all_builds_give_the_same_lists(spark):
    d = docs(spark)
    want = lists(ix.list_rows(an.term_frequencies(an.tokens(d))))
    builds = [ix.decode_lists(ix.build_sorted(d, s, block=2)) for s in ("marker", "join", "buffer")]
    builds += [ix.decode_lists(ix.build_sorted(d, "join", code=c), c) for c in ("rice", "gamma", "delta", "vbyte")]
    builds += [ix.build_local_merge(d, 2), ix.build_partial_lists(d), ix.build_doc_partitioned(d, 3).drop("seg"), ix.build_external_sort(d, 3)]
    builds += [ix.decode_lists(ix.build_blocked(d, 1)), ix.compact(ix.append_batch(ix.append_batch([], d.where("docno < 3")), d.where("docno >= 3")))]
    for b in builds:
        assert lists(ix.list_rows(b)) == want


def test_lists_stay_open_between_batches(spark):
    old = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 1)
    try:
        d = docs(spark)
        packed = ix.build_sorted(d, "marker")
        assert packed.count() == packed.select("term").distinct().count()
        assert lists(ix.list_rows(ix.decode_lists(packed))) == lists(ix.list_rows(an.term_frequencies(an.tokens(d))))
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", old)


def test_one_shuffle_and_no_row_udf(spark):
    plan = ix.by_term_docno(an.analyze_arrow(docs(spark)).where("kind <> 'l'"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1
    assert "BatchEvalPython" not in plan


def rows_for(enc, rows):
    """Feeds (term, docno, tf, df) rows."""
    t, d, f, df = zip(*rows)
    return enc.add(pa.array(t), np.array(d), np.array(f), np.array(df))


def test_encoder_wants_the_df_first():
    enc = ix.ListEncoder(10)
    assert rows_for(enc, [("t", 0, 3, 0), ("t", 2, 1, 0), ("t", 5, 1, 0), ("t", 9, 1, 0)]) is None  # the list is open
    (row,) = enc.finish().to_pylist()
    assert (row["n"], row["first_docno"], row["last_docno"], row["b"], row["bits"]) == (3, 2, 9, 2, 8 + 3)
    with pytest.raises(ValueError, match="before their df"):
        rows_for(ix.ListEncoder(10), [("t", 2, 1, 0), ("u", 0, 1, 0)])


@pytest.mark.parametrize("code", ["golomb", "rice", "gamma", "delta", "vbyte"])
@pytest.mark.parametrize("marked", [True, False])
def test_lists_go_on_over_batches_and_blocks(spark, code, marked):
    rng = np.random.default_rng(4)
    want = []
    for i, df in enumerate([1, 2, 700, 30, 1, 95, 3]):
        docnos = np.sort(rng.choice(np.arange(1, 3000), df, replace=False))
        want += [(f"t{i}", int(x), int(rng.integers(1, 9)), df) for x in docnos]
    rows = [(t, d, f, None if marked else df) for t, d, f, df in want]
    if marked:
        rows += [(t, 0, part, None) for t, df in {(w[0], w[3]) for w in want} for part in ((df - 1, 1) if df > 1 else (1,))]
    frame = ix.by_term_docno(spark.createDataFrame(rows, "term string, docno long, tf long, df long"), n=2)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        packed = ix.encode_sorted(frame, 3000, code, block=64)
        assert sorted(tuple(r) for r in ix.decode_lists(packed, code).collect()) == sorted(w[:3] for w in want)
        blocks = packed.where("term = 't2'").orderBy("block").select("block", "n").collect()
        assert [tuple(r) for r in blocks] == [(i, min(64, 700 - 64 * i)) for i in range(11)]
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert sorted(tuple(r) for r in ix.decode_lists(ix.encode_sorted(frame, 3000, code), code).collect()) == sorted(w[:3] for w in want)


@pytest.mark.parametrize("long_list", [0, 3])
def test_blocked_lists_read_back(spark, long_list):
    d = docs(spark)
    want = sorted(map(tuple, an.term_frequencies(an.tokens(d)).select("term", "docno", "tf").collect()))
    packed = ix.build_blocked(d, 1, long_list=long_list)
    assert sorted(map(tuple, ix.decode_lists(packed).collect())) == want
    assert packed.groupBy("term").count().agg(F.max("count")).first()[0] > 1


def test_no_generations_and_no_documents(spark):
    assert ix.compact([]).count() == 0
    none = docs(spark).limit(0)
    for build in (lambda: ix.build_sorted(none), lambda: ix.build_blocked(none), lambda: ix.build_partial_lists(none), lambda: ix.build_local_merge(none), lambda: ix.build_sorted(none, "join")):
        assert build().count() == 0


def test_numbering_is_dense_over_any_keys(spark):
    d = spark.createDataFrame([(k,) for k in (90, -4, 7, 1000, 55)], "k long").repartition(3)
    assert [r.docno for r in an.number_documents(d, "k").orderBy("k").collect()] == [1, 2, 3, 4, 5]


def test_stemmer_on_published_examples():
    pairs = (
        "caresses caress ponies poni cats cat feed feed agreed agre plastered plaster bled bled motoring motor sing sing conflated conflat troubled troubl sized size hopping hop "
        "tanned tan falling fall hissing hiss fizzed fizz failing fail filing file happy happi sky sky relational relat conditional condit rational ration valenci valenc digitizer digit "
        "conformabli conform radicalli radic differentli differ vileli vile analogousli analog vietnamization vietnam predication predic operator oper feudalism feudal decisiveness decis "
        "hopefulness hope callousness callous formaliti formal sensitiviti sensit sensibiliti sensibl triplicate triplic formative form formalize formal electriciti electr electrical electr "
        "hopeful hope goodness good revival reviv allowance allow inference infer airliner airlin gyroscopic gyroscop adjustable adjust defensible defens irritant irrit replacement replac "
        "adjustment adjust dependent depend adoption adopt communism commun activate activ angulariti angular homologous homolog effective effect bowdlerize bowdler probate probat rate rate "
        "cease ceas controll control roll roll"
    ).split()
    assert [stem(w) for w in pairs[::2]] == pairs[1::2]


def test_front_coded_vocabulary_reads_back(spark):
    words = sorted({w for t in ("a ab abc abcd b ba bab z ä äb", "über übers") for w in t.split()}, key=str.encode)
    terms = spark.createDataFrame([(w,) for w in words], "term string").repartition(3)
    blocks = ix.front_coded(terms, 4)
    assert sorted(r.term for r in ix.front_decoded(blocks).collect()) == sorted(words)
    assert {r.term for r in ix.lookup(blocks, spark.createDataFrame([("abc",), ("nope",), ("äb",)], "term string")).collect()} == {"abc", "äb"}


def test_round_trips_are_compared_where_the_lists_are(spark, tiny, monkeypatch):
    """One shuffle deals the postings, nothing else moves; rows that come back wrong are counted on both sides."""
    from types import SimpleNamespace

    from strandex import catalog
    from strandex.fixtures import Fixtures
    from strandex.operators import index as ix

    df = catalog.codec_roundtrip(Fixtures(spark, tiny))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning(term") == 1 and "Join" not in plan
    assert {tuple(r) for r in df.collect()} == {(c, 0) for c in ("golomb", "rice", "gamma", "delta", "vbyte")}
    rows = spark.createDataFrame([("a", d, 1, 5) for d in (1, 3, 4, 9, 11)] + [("b", 2, 7, 1)], "term string, docno long, tf long, df long").coalesce(1).sortWithinPartitions("term", "docno")
    assert [tuple(r) for r in ix.roundtrip(rows, 11, ("gamma", "rice"), block=2).collect()] == [("gamma", 0), ("rice", 0)]
    real = ix._decoded

    def off(batches, code):
        import pyarrow as pa
        import pyarrow.compute as pc

        for b in real(batches, code):
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pc.if_else(pc.equal(b.column(1), 9), 2, b.column(2)).cast(pa.int64())], schema=b.schema)

    seen = {}
    fake = SimpleNamespace(select=lambda *c: SimpleNamespace(mapInArrow=lambda run, schema: seen.setdefault("run", run)))
    ix.roundtrip(fake, 11, ("gamma",), block=2)
    monkeypatch.setattr(ix, "_decoded", off)
    got = list(seen["run"](rows.toArrow().to_batches()))
    assert got[0].column("mismatches").to_pylist() == [2]
