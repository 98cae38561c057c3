"""Effectiveness measures of runs: exact, sampled, expected; tests between runs; timing."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .search import ROUND


def judged(run: DataFrame, qrels: DataFrame) -> DataFrame:
    """run(qid, doc_id, rank) with rel, 0 where there is no judgement."""
    return run.select("qid", "doc_id", "rank").join(qrels.select("qid", "doc_id", "rel"), ["qid", "doc_id"], "left").withColumn("rel", F.coalesce("rel", F.lit(0)))


def totals(qrels: DataFrame) -> DataFrame:
    """(qid, r): relevant documents of each query that has any."""
    return qrels.where("rel > 0").groupBy("qid").agg(F.count("*").alias("r"))


def precision_at(run: DataFrame, qrels: DataFrame, ks=(5, 10, 30), queries: DataFrame | None = None) -> DataFrame:
    """qid, p5, p10, ...: relevant in the top k over k, also where fewer are returned.

    queries(qid) are those that were asked: one without hits has 0, so that means of
    two runs are over the same queries. Without it only queries with hits have a row.
    """
    j = judged(run, qrels)
    if queries is not None:
        j = queries.select("qid").distinct().join(j, "qid", "left")
    return j.groupBy("qid").agg(*[F.round(F.sum(F.when((F.col("rank") <= k) & (F.col("rel") > 0), 1).otherwise(0)) / F.lit(k), ROUND).alias(f"p{k}") for k in ks])


def _cumulative():
    return Window.partitionBy("qid").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)


def average_precision(run: DataFrame, qrels: DataFrame) -> DataFrame:
    hit = (F.col("rel") > 0).cast("int")
    j = judged(run, qrels).withColumn("_h", F.sum(hit).over(_cumulative()))
    s = j.groupBy("qid").agg(F.sum(F.when(F.col("rel") > 0, F.col("_h") / F.col("rank")).otherwise(0.0)).alias("s"))
    return totals(qrels).join(s, "qid", "left").select("qid", F.round(F.coalesce("s", F.lit(0.0)) / F.col("r"), ROUND).alias("ap"))


def r_precision(run: DataFrame, qrels: DataFrame) -> DataFrame:
    t = totals(qrels)
    j = judged(run, qrels).join(t, "qid").where("rank <= r and rel > 0").groupBy("qid").agg(F.count("*").alias("h"))
    return t.join(j, "qid", "left").select("qid", F.round(F.coalesce("h", F.lit(0)) / F.col("r"), ROUND).alias("rprec"))


def ndcg(run: DataFrame, qrels: DataFrame, k: int = 10) -> DataFrame:
    gain = F.col("rel") / F.log2(F.col("rank") + 1)
    got = judged(run, qrels).where(F.col("rank") <= k).groupBy("qid").agg(F.sum(gain).alias("dcg"))
    best = qrels.where("rel > 0").withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("rel"), "doc_id"))).where(F.col("rank") <= k)
    ideal = best.groupBy("qid").agg(F.sum(gain).alias("ideal"))
    return ideal.join(got, "qid", "left").select("qid", F.round(F.coalesce("dcg", F.lit(0.0)) / F.col("ideal"), ROUND).alias("ndcg"))


def reciprocal_rank(run: DataFrame, qrels: DataFrame) -> DataFrame:
    f = judged(run, qrels).where("rel > 0").groupBy("qid").agg(F.min("rank").alias("f"))
    return totals(qrels).join(f, "qid", "left").select("qid", F.round(F.coalesce(1 / F.col("f"), F.lit(0.0)), ROUND).alias("rr"))


def recall_at(run: DataFrame, qrels: DataFrame, k: int = 100) -> DataFrame:
    h = judged(run, qrels).where((F.col("rank") <= k) & (F.col("rel") > 0)).groupBy("qid").agg(F.count("*").alias("h"))
    return totals(qrels).join(h, "qid", "left").select("qid", F.round(F.coalesce("h", F.lit(0)) / F.col("r"), ROUND).alias("recall"), (F.coalesce("h", F.lit(0)) > 0).cast("int").alias("success"))


# --- sampled judgements: sample(qid, doc_id, rel, incl_prob) holds what was judged -------------------


def _sampled(run: DataFrame, sample: DataFrame) -> DataFrame:
    j = run.select("qid", "doc_id", "rank").join(sample, ["qid", "doc_id"], "left")
    return j.withColumn("w", F.coalesce((F.col("rel") > 0).cast("double") / F.col("incl_prob"), F.lit(0.0)))


def sampled_total(sample: DataFrame) -> DataFrame:
    return sample.groupBy("qid").agg(F.sum((F.col("rel") > 0).cast("double") / F.col("incl_prob")).alias("r"))


def sampled_map(run: DataFrame, sample: DataFrame) -> DataFrame:
    """Sum over judged relevant of (1 + weights of relevant above) / (pi * rank), over the estimated R."""
    before = Window.partitionBy("qid").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    j = _sampled(run, sample).withColumn("_b", F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    s = j.groupBy("qid").agg(F.sum(F.col("w") / F.col("rank") * (1 + F.col("_b"))).alias("s"))
    return sampled_total(sample).where("r > 0").join(s, "qid", "left").select("qid", F.round(F.coalesce("s", F.lit(0.0)) / F.col("r"), ROUND).alias("sap"))


def sampled_p(run: DataFrame, sample: DataFrame, k: int = 30) -> DataFrame:
    return _sampled(run, sample).groupBy("qid").agg(F.round(F.sum(F.when(F.col("rank") <= k, F.col("w")).otherwise(0.0)) / k, ROUND).alias("sp"))


def sampled_rprec(run: DataFrame, sample: DataFrame) -> DataFrame:
    t = sampled_total(sample).where("r > 0").withColumn("cut", F.greatest(F.lit(1), F.round("r")).cast("int"))
    s = _sampled(run, sample).join(t, "qid").where("rank <= cut").groupBy("qid").agg(F.sum("w").alias("s"))
    return t.join(s, "qid", "left").select("qid", F.round(F.coalesce("s", F.lit(0.0)) / F.col("cut"), ROUND).alias("srprec"))


def sampled_ndcg(run: DataFrame, sample: DataFrame) -> DataFrame:
    """Estimated gain over the ideal gain of round(R) relevant documents at the top."""
    t = sampled_total(sample).where("r > 0").withColumn("cut", F.greatest(F.lit(1), F.round("r")).cast("int"))
    ideal = F.aggregate(F.sequence(F.lit(1), F.col("cut")), F.lit(0.0), lambda a, i: a + 1 / F.log2(i + F.lit(1.0)))
    s = _sampled(run, sample).groupBy("qid").agg(F.sum(F.col("w") / F.log2(F.col("rank") + 1)).alias("s"))
    return t.join(s, "qid", "left").select("qid", F.round(F.coalesce("s", F.lit(0.0)) / ideal, ROUND).alias("sndcg"))


# --- expected values: prob(qid, doc_id, p) ------------------------------------------------------------


def expected(run: DataFrame, prob: DataFrame, ks=(5, 10)) -> DataFrame:
    """qid, ep5, ep10, er, erprec, eap: expectations under independent relevance with the given probabilities.

    The expected number relevant is over the retrieved; AP is the ratio of expectations.
    """
    before = Window.partitionBy("qid").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    j = run.select("qid", "doc_id", "rank").join(prob, ["qid", "doc_id"], "left").withColumn("p", F.coalesce("p", F.lit(0.0)))
    j = j.withColumn("_b", F.coalesce(F.sum("p").over(before), F.lit(0.0))).withColumn("_er", F.sum("p").over(Window.partitionBy("qid")))
    cut_at = F.greatest(F.lit(1), F.round("_er")).cast("int")
    return j.groupBy("qid").agg(
        *[F.round(F.sum(F.when(F.col("rank") <= k, F.col("p")).otherwise(0.0)) / k, ROUND).alias(f"ep{k}") for k in ks],
        F.round(F.max("_er"), ROUND).alias("er"),
        F.round(F.sum(F.when(F.col("rank") <= cut_at, F.col("p")).otherwise(0.0)) / F.max(cut_at), ROUND).alias("erprec"),
        F.round(F.try_divide(F.sum((F.col("p") + F.col("p") * F.col("_b")) / F.col("rank")), F.max("_er")), ROUND).alias("eap"),
    )


def relevance_prior(run: DataFrame, sample: DataFrame, band: int = 10) -> DataFrame:
    """(qid, doc_id, p): judged 0 or 1, else the rate of its band of ranks among the judged (0 for bands without)."""
    j = run.select("qid", "doc_id", "rank").join(sample.select("qid", "doc_id", "rel"), ["qid", "doc_id"], "left").withColumn("_band", F.floor((F.col("rank") - 1) / band))
    rate = j.where("rel is not null").groupBy("_band").agg(F.avg((F.col("rel") > 0).cast("double")).alias("_r"))
    return j.join(F.broadcast(rate), "_band", "left").select("qid", "doc_id", F.coalesce((F.col("rel") > 0).cast("double"), "_r", F.lit(0.0)).alias("p"))


def fit_relevance_prior(run: DataFrame, sample: DataFrame):
    """Logistic regression of judged relevance on a hit's rank (log) and score: a chance for what isn't judged."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    judged_hits = _prior_features(run).join(sample.select("qid", "doc_id", (F.col("rel") > 0).cast("double").alias("label"), F.lit(1.0).alias("_one"), "incl_prob"), ["qid", "doc_id"])
    # a judged hit stands for as many as its chance to be judged says
    rows = judged_hits.withColumn("weight", F.col("_one") / F.col("incl_prob"))
    stages = [VectorAssembler(inputCols=["log_rank", "score"], outputCol="x"), LogisticRegression(featuresCol="x", weightCol="weight", regParam=0.01)]
    return Pipeline(stages=stages).fit(rows)


def _prior_features(run: DataFrame) -> DataFrame:
    return run.select("qid", "doc_id", "rank", "score", F.log(F.col("rank").cast("double")).alias("log_rank"))


def learned_prior(model, run: DataFrame, sample: DataFrame) -> DataFrame:
    """(qid, doc_id, p): judged 0 or 1, else the model's chance."""
    from pyspark.ml.functions import vector_to_array

    p = model.transform(_prior_features(run)).select("qid", "doc_id", vector_to_array("probability")[1].alias("_p"))
    j = p.join(sample.select("qid", "doc_id", "rel"), ["qid", "doc_id"], "left")
    return j.select("qid", "doc_id", F.coalesce((F.col("rel") > 0).cast("double"), F.round("_p", ROUND)).alias("p"))


def next_to_judge(run_a: DataFrame, run_b: DataFrame, sample: DataFrame, n: int = 1) -> DataFrame:
    """For each query the n unjudged documents that can move the difference of average precisions most: by |1/rank_a - 1/rank_b|."""
    a, b = run_a.select("qid", "doc_id", F.col("rank").alias("ra")), run_b.select("qid", "doc_id", F.col("rank").alias("rb"))
    both = a.join(b, ["qid", "doc_id"], "full").join(sample.select("qid", "doc_id"), ["qid", "doc_id"], "left_anti")
    both = both.withColumn("effect", F.round(F.abs(F.coalesce(1 / F.col("ra"), F.lit(0.0)) - F.coalesce(1 / F.col("rb"), F.lit(0.0))), ROUND))
    w = Window.partitionBy("qid").orderBy(F.desc("effect"), "doc_id")
    return both.withColumn("place", F.row_number().over(w)).where(F.col("place") <= n).select("qid", "doc_id", "effect", "place")


# --- comparisons ----------------------------------------------------------------------------------------


def relative_gain(base: DataFrame, run: DataFrame, measure: str) -> DataFrame:
    """Means over queries of both, and (new - old) / old."""
    x, y = base.agg(F.avg(measure).alias("old")), run.agg(F.avg(measure).alias("new"))
    return x.crossJoin(y).select(F.round("old", ROUND).alias("old"), F.round("new", ROUND).alias("new"), F.round(F.try_divide(F.col("new") - F.col("old"), F.col("old")), ROUND).alias("gain"))


def most_improved(base: DataFrame, run: DataFrame, measure: str, n: int = 10) -> DataFrame:
    x, y = base.select("qid", F.col(measure).alias("before")), run.select("qid", F.col(measure).alias("after"))
    z = x.join(y, "qid", "full").select("qid", F.coalesce("before", F.lit(0.0)).alias("before"), F.coalesce("after", F.lit(0.0)).alias("after"))
    return z.withColumn("change", F.round(F.col("after") - F.col("before"), ROUND)).orderBy(F.desc("change"), "qid").limit(n)


def signed_ranks(a: DataFrame, b: DataFrame, measure: str) -> DataFrame:
    """One row: n, w_plus, w_minus, ties (sum of t^3 - t): zero differences dropped, mid-ranks of absolute ones. Ranks are per query set, so small."""
    x = a.select("qid", F.col(measure).alias("_a")).join(b.select("qid", F.col(measure).alias("_b")), "qid", "full")
    diff = x.select(F.round(F.coalesce("_b", F.lit(0.0)) - F.coalesce("_a", F.lit(0.0)), ROUND).alias("d")).where("d <> 0").withColumn("m", F.abs("d"))
    by_size = diff.groupBy("m").agg(F.count("*").alias("t"), F.sum((F.col("d") > 0).cast("long")).alias("up"))
    w = Window.orderBy("m").rowsBetween(Window.unboundedPreceding, -1)
    mid = by_size.withColumn("mid", F.coalesce(F.sum("t").over(w), F.lit(0)) + (F.col("t") + 1) / 2.0)
    zero = F.lit(0.0)
    return mid.agg(
        F.coalesce(F.sum("t"), F.lit(0)).alias("n"), F.coalesce(F.sum(F.col("mid") * F.col("up")), zero).alias("w_plus"),
        F.coalesce(F.sum(F.col("mid") * (F.col("t") - F.col("up"))), zero).alias("w_minus"), F.coalesce(F.sum(F.pow("t", F.lit(3)) - F.col("t")), zero).alias("ties"),
    )


def normal_tail(z):
    """Upper tail of the normal law for z >= 0, by a rational approximation (error under 7.5e-8)."""
    # fixed values: coefficients of the approximation
    p, c = 0.2316419, (0.319381530, -0.356563782, 1.781477937, -1.821255978, 1.330274429)
    t = 1 / (1 + F.lit(p) * z)
    poly = sum((F.lit(x) * F.pow(t, F.lit(float(i + 1))) for i, x in enumerate(c[1:], 1)), F.lit(c[0]) * t)
    return F.exp(-z * z / 2) / F.sqrt(F.lit(2.0) * F.pi()) * poly


#: Differences up to which wilcoxon() counts sign patterns, if there are no ties.
EXACT_UP_TO = 25


def wilcoxon(a: DataFrame, b: DataFrame, measure: str, exact_up_to: int = 0) -> DataFrame:
    """n, w_plus, w_minus, z and the two-sided p of the normal form with tie correction.

    With exact_up_to (EXACT_UP_TO is a usual choice) p is exact for up to as many
    differences without ties: sign patterns are counted, in a table of rank sums.
    """
    s = signed_ranks(a, b, measure)
    if exact_up_to:
        got = s.first()
        if got["n"] <= exact_up_to and not got["ties"]:
            normal = wilcoxon(a, b, measure)
            return normal.withColumn("p", F.lit(round(wilcoxon_exact(got["n"], min(got["w_plus"], got["w_minus"])), 5)))
    n = F.col("n").cast("double")
    var = n * (n + 1) * (2 * n + 1) / 24 - F.col("ties") / 48
    z = F.when(var > 0, F.abs(F.col("w_plus") - n * (n + 1) / 4) / F.sqrt(F.when(var > 0, var))).otherwise(0.0)
    return s.select("n", "w_plus", "w_minus", F.round(z, ROUND).alias("z"), F.round(F.least(F.lit(1.0), 2 * normal_tail(z)), 5).alias("p"))


def marks(p) -> Column:
    """How tables mark a two-sided p: ** under .01, * under .05."""
    return F.when(p < 0.01, "**").when(p < 0.05, "*").otherwise("")


def wilcoxon_exact(n: int, w: float) -> float:
    """Two-sided p of the smaller rank sum w of n untied differences, counted over all sign patterns."""
    ways = [1]
    for r in range(1, n + 1):
        more = [0] * (len(ways) + r)
        for s, c in enumerate(ways):
            more[s] += c
            more[s + r] += c
        ways = more
    return min(1.0, 2 * sum(ways[: int(w) + 1]) / 2**n)


def timed(action: Callable[[], DataFrame], trials: int = 3) -> tuple[float, float, float]:
    """(mean, least, most) seconds of running a frame to its end with no sink."""
    took = []
    for _ in range(trials):
        t = time.perf_counter()
        action().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return sum(took) / len(took), min(took), max(took)


def counted(df: DataFrame, name: str):
    """df with an observation of how many rows pass here when it runs: (frame, observation)."""
    from pyspark.sql import Observation

    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen
