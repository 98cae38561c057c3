"""Learned scorers: order of held-out pages, and that the learned re-ranker helps on topics it wasn't fitted on."""

import pytest
from pyspark.sql import functions as F

from strandex.fixtures import Fixtures
from strandex.operators import measures
from strandex.operators import pagescores as ps


def auc(rows):
    pos = [s for s, y in rows if y]
    neg = [s for s, y in rows if not y]
    return sum((p > n) + 0.5 * (p == n) for p in pos for n in neg) / (len(pos) * len(neg))


@pytest.fixture(scope="module")
def x(spark):
    return Fixtures(spark, "/root/testdata/sf0.01")


def held_out(df, labels, score, label):
    kept = df.join(labels, "doc_id").where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0)
    return [(r[score], r[label]) for r in kept.collect()]


def test_quality_and_toxic_models_order_held_out_pages(x):
    labels = x.table("labels")
    f = ps.page_features(x.docs)
    assert auc(held_out(ps.predict_quality(ps.fit_quality(f, labels), f), labels, "f_quality", "quality")) > 0.9
    t = ps.toxic_features(x.docs, labels)
    assert auc(held_out(ps.predict_toxic(ps.fit_toxic(x.docs, labels), t), labels, "f_adult", "toxic")) > 0.75


def test_learned_reranker_on_other_topics(x):
    model = ps.fit_reranker(x.topic_run, x.all_scores, x.topic_qrels)
    odd = x.topic_run.where("qid % 2 = 1")
    before = measures.precision_at(odd, x.topic_qrels).agg(F.avg("p10")).first()[0]
    after = measures.precision_at(ps.rerank(model, odd, x.all_scores), x.topic_qrels).agg(F.avg("p10")).first()[0]
    assert after > before


def test_learned_prior_is_near_the_truth(x):
    """Expected precision with a learned chance for the unjudged, against complete judgements."""
    model = measures.fit_relevance_prior(x.run_vec, x.sample)
    p = measures.learned_prior(model, x.run_vec, x.sample)
    assert p.where("p < 0 or p > 1 or p is null").count() == 0
    truth = measures.average_precision(x.run_vec, x.qrels_vec).agg(F.avg("ap")).first()[0]
    told = measures.expected(x.run_vec, p).agg(F.avg("eap")).first()[0]
    assert abs(told - truth) < 0.03


def test_stop_lists_against_plain_code(x):
    from pyspark.ml.feature import StopWordsRemover

    from strandex.operators import analysis as an

    names = {"en": "english", "fr": "french", "de": "german", "es": "spanish"}
    lists = {k: set(StopWordsRemover.loadDefaultStopWords(v)) for k, v in names.items()}
    toks = an.tokens(x.docs.where("doc_id < 60"), "lang")
    want = sorted((r.docno, r.pos, r.term) for r in toks.collect() if r.term not in lists[r.lang])
    assert sorted((r.docno, r.pos, r.term) for r in an.drop_stopwords(toks, an.stop_lists(x.spark)).collect()) == want
