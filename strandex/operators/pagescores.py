"""Spam, adult and quality scores of pages; filtering and re-scoring of runs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut
from . import analysis as an
from .search import ROUND, top_k

CONSERVATIVE = (0.9, 0.9, 0.1)  # adult threshold, spam threshold, quality exponent
MODERATE = (0.75, 0.75, 0.25)


def page_features(docs: DataFrame) -> DataFrame:
    """Shares that junk gives away: symbols, capitals, distinct words, repeated lines; and length."""
    n = F.greatest(F.length("text"), F.lit(1))
    words = an.tokenize(F.col("text"))
    lines = F.filter(F.split("text", "\n"), lambda x: x != "")
    return docs.select(
        "doc_id",
        F.round(F.length(F.regexp_replace("text", r"[^!#$%&*|]+", "")) / n, ROUND).alias("symbols"),
        F.round(F.length(F.regexp_replace("text", r"[^A-Z]+", "")) / n, ROUND).alias("capitals"),
        F.round(F.size(F.array_distinct(words)) / F.greatest(F.size(words), F.lit(1)), ROUND).alias("distinct_words"),
        F.round(1 - F.size(F.array_distinct(lines)) / F.greatest(F.size(lines), F.lit(1)), ROUND).alias("repeated_lines"),
        F.length("text").cast("long").alias("length"),
    )


def spam_score(features: DataFrame) -> DataFrame:
    """(doc_id, f_spam): a weighted sum kept in [0, 1]; 1 is spam."""
    s = 6.0 * F.col("symbols") + 1.5 * F.greatest(F.col("capitals") - 0.1, F.lit(0.0)) + 0.5 * F.col("repeated_lines")
    return features.select("doc_id", F.round(F.least(F.lit(1.0), F.greatest(F.lit(0.0), s)), ROUND).alias("f_spam"))


def adult_lexicon(docs: DataFrame, labels: DataFrame, least: int = 5, rate: float = 0.5, postings: DataFrame | None = None) -> DataFrame:
    """Terms whose labelled documents are mostly toxic; postings of docs, where there are any, spare their texts."""
    if postings is None:
        has = an.tokens(docs.join(labels.select("doc_id").distinct(), "doc_id", "left_semi"), "doc_id").select("doc_id", "term").distinct()
    else:
        has = postings.select((F.col("docno") - 1).alias("doc_id"), "term")
    t = has.join(labels.select("doc_id", "toxic"), "doc_id").groupBy("term").agg(F.count("*").alias("n"), F.avg("toxic").alias("p"))
    return t.where((F.col("n") >= least) & (F.col("p") >= rate)).select("term")


def adult_score(docs: DataFrame, lexicon: DataFrame, a: float = 0.7, postings: DataFrame | None = None) -> DataFrame:
    """(doc_id, f_adult): 1 - exp(-a * hits of the lexicon)."""
    if postings is None:
        hits = an.tokens(docs, "doc_id").join(lexicon, "term", "left_semi").groupBy("doc_id").agg(F.count("*").alias("h"))
    else:
        hits = postings.join(lexicon, "term", "left_semi").groupBy((F.col("docno") - 1).alias("doc_id")).agg(F.sum("tf").alias("h"))
    all_docs = docs.select("doc_id").join(hits, "doc_id", "left")
    return all_docs.select("doc_id", F.round(1 - F.exp(-F.lit(a) * F.coalesce("h", F.lit(0))), ROUND).alias("f_adult"))


def held_out(doc_id: Column) -> Column:
    """True for the ids (3 of 16) that scores never learn from: only they are judged."""
    return F.substring(F.md5(doc_id.cast("string").cast("binary")), 1, 1) < "3"


def known_pages(labels: DataFrame) -> DataFrame:
    """(doc_id, q, t, held): one row a labelled document, the worse of contradicting labels."""
    return labels.groupBy("doc_id").agg(F.min("quality").alias("q"), F.max("toxic").alias("t")).withColumn("held", held_out(F.col("doc_id")))


#: Bins of the quality model: feature, factor, last bin.
BINS = (("symbols", 50, 10), ("capitals", 50, 10), ("distinct_words", 10, 10), ("repeated_lines", 10, 10))
_MOST = 17  # bins of a feature, for smoothing


def _binned(features: DataFrame) -> DataFrame:
    """(doc_id, f, v): a row for each feature."""
    cols = [F.least(F.lit(last), F.floor(F.col(f) * factor)).cast("int").alias(f) for f, factor, last in BINS]
    size = F.least(F.lit(16), F.length(F.bin("length"))).cast("int").alias("size")
    return features.select("doc_id", *cols, size).unpivot("doc_id", [f for f, *_ in BINS] + ["size"], "f", "v")


def quality_scores(features: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, f_quality): chance of a good label by binned features taken as independent, learnt from labels that aren't held out."""
    binned = _binned(features)
    known = known_pages(labels).where("not held and q is not null")
    counts = binned.join(known, "doc_id").groupBy("f", "v").agg(F.sum("q").alias("_good"), F.sum(1 - F.col("q")).alias("_bad"))  # a row a bin
    of = known.agg(F.coalesce(F.sum("q"), F.lit(0)).alias("g"), F.coalesce(F.sum(1 - F.col("q")), F.lit(0)).alias("b"))
    got = binned.join(F.broadcast(counts), ["f", "v"], "left").crossJoin(F.broadcast(of))

    def share(n: str, total: str) -> Column:
        return F.log((F.coalesce(F.col(n), F.lit(0)) + F.lit(1.0)) / (F.col(total) + F.lit(float(_MOST))))

    odds = F.log((F.first("g") + F.lit(1.0)) / (F.first("b") + F.lit(1.0))) + F.sum(share("_good", "g") - share("_bad", "b"))
    return got.groupBy("doc_id").agg(F.round(1 / (1 + F.exp(-odds)), ROUND).alias("f_quality"))


def learned_scores(docs: DataFrame, labels: DataFrame, postings: DataFrame | None = None) -> DataFrame:
    """(doc_id, f_spam, f_adult, f_quality, length) of all documents: spam by rule, the others learnt from labels that aren't held out.

    Features are written once, a few numbers a document, as four sides read them.
    """
    features = cut(page_features(docs), "features")
    words = adult_lexicon(docs, labels.where(~held_out(F.col("doc_id"))), postings=postings)
    got = spam_score(features).join(adult_score(docs, words, postings=postings), "doc_id").join(quality_scores(features, labels), "doc_id")
    return got.join(features.select("doc_id", "length"), "doc_id")


def page_scores(df: DataFrame) -> DataFrame:
    """Scores from any provider as (doc_id, f_spam, f_adult, f_quality); one outside [0, 1], or no number, fails the query that reads it."""
    def within(c: str) -> Column:
        said = F.concat(F.lit(f"{c} outside [0, 1]: "), F.coalesce(F.col(c).cast("string"), F.lit("null")))
        return F.when(F.col(c).between(0.0, 1.0), F.col(c).cast("double")).otherwise(F.raise_error(said).cast("double")).alias(c)

    return df.select("doc_id", *[within(c) for c in ("f_spam", "f_adult", "f_quality")])


def fit_quality(features: DataFrame, labels: DataFrame):
    """Logistic regression of the quality label on features; rows with crc32(doc_id) % 5 = 0 are kept out."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    cols = ["symbols", "capitals", "distinct_words", "repeated_lines"]
    train = features.join(labels.select("doc_id", F.col("quality").cast("double").alias("label")), "doc_id")
    train = train.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)
    return Pipeline(stages=[VectorAssembler(inputCols=cols, outputCol="x"), LogisticRegression(featuresCol="x", regParam=0.01)]).fit(train)


def predict_quality(model, features: DataFrame) -> DataFrame:
    from pyspark.ml.functions import vector_to_array

    p = vector_to_array("probability")[1]
    return model.transform(features).select("doc_id", F.round(p, ROUND).alias("f_quality"))


def fit_toxic(docs: DataFrame, labels: DataFrame):
    """Logistic regression of the toxic label on lexicon hits and page features; the same ids are kept out."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    rows = toxic_features(docs, labels).join(labels.select("doc_id", F.col("toxic").cast("double").alias("label")), "doc_id")
    rows = rows.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)
    return Pipeline(stages=[VectorAssembler(inputCols=["f_adult", "f_spam"], outputCol="x"), LogisticRegression(featuresCol="x", regParam=0.01)]).fit(rows)


def toxic_features(docs: DataFrame, labels: DataFrame) -> DataFrame:
    known = labels.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)
    return adult_score(docs, adult_lexicon(docs, known)).join(spam_score(page_features(docs)), "doc_id")


def predict_toxic(model, features: DataFrame) -> DataFrame:
    from pyspark.ml.functions import vector_to_array

    return model.transform(features).select("doc_id", F.round(vector_to_array("probability")[1], ROUND).alias("f_adult"))


def fit_reranker(run: DataFrame, scores: DataFrame, qrels: DataFrame):
    """Logistic re-ranker on a hit's score and its page scores, learnt from judged hits of even query ids."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    rows = reranker_features(run, scores).join(qrels.select("qid", "doc_id", F.lit(1.0).alias("label")), ["qid", "doc_id"], "left").na.fill(0.0, ["label"])
    stages = [VectorAssembler(inputCols=["score", "f_spam", "f_adult", "f_quality"], outputCol="x"), LogisticRegression(featuresCol="x", regParam=0.01)]
    return Pipeline(stages=stages).fit(rows.where("qid % 2 = 0"))


def reranker_features(run: DataFrame, scores: DataFrame) -> DataFrame:
    return run.drop("rank").join(scores, "doc_id", "left").na.fill({"f_spam": 0.0, "f_adult": 0.0, "f_quality": 1.0})


def rerank(model, run: DataFrame, scores: DataFrame, k: int = 1000) -> DataFrame:
    from pyspark.ml.functions import vector_to_array

    new = model.transform(reranker_features(run, scores)).select("qid", "docno", "doc_id", F.round(vector_to_array("probability")[1], ROUND).alias("score"))
    return top_k(new, k)


def coverage(run: DataFrame, scores: DataFrame) -> DataFrame:
    """Share of retrieved documents that have scores."""
    s = scores.select("doc_id", F.lit(1.0).alias("_s"))
    return run.join(s, "doc_id", "left").agg(F.count("*").alias("retrieved"), F.round(F.avg(F.coalesce("_s", F.lit(0.0))), ROUND).alias("coverage"))


def rescored(score: Column, q: Column, alpha) -> Column:
    return score * F.pow(q, alpha)


def rescore(
    run: DataFrame, scores: DataFrame, tau_a, tau_s, alpha_q, missing: str = "neutral", sign: str = "as_given", keep_filtered: bool = False
) -> DataFrame:
    """run with filtered rows gone (or at -Infinity) and score times quality to the power alpha_q.

    Thresholds are strict. missing 'neutral' lets documents without scores pass
    unchanged, 'drop' filters them. sign 'shifted' first takes the query's least score
    off, as a factor below 1 would raise negative scores.
    """
    lit = lambda x: x if isinstance(x, Column) else F.lit(float(x))
    got = run.join(scores.select("doc_id", "f_spam", "f_adult", "f_quality"), "doc_id", "left" if missing == "neutral" else "inner")
    base = F.col("score")
    if sign == "shifted":
        base = base - F.min("score").over(Window.partitionBy("qid"))
    keep = (F.coalesce("f_adult", F.lit(0.0)) < lit(tau_a)) & (F.coalesce("f_spam", F.lit(0.0)) < lit(tau_s))
    new = F.round(rescored(base, F.coalesce("f_quality", F.lit(1.0)), lit(alpha_q)), ROUND)
    out = got.withColumn("score", F.when(keep, new).otherwise(F.lit(float("-inf"))))
    return (out if keep_filtered else out.where(F.col("score") != F.lit(float("-inf")))).drop("f_spam", "f_adult", "f_quality")


def postprocess(run: DataFrame, scores: DataFrame, setting: tuple[float, float, float], depth_in: int = 2000, depth_out: int = 1000, **kw) -> DataFrame:
    """depth_in hits in, re-scored, depth_out back."""
    return top_k(rescore(run.where(F.col("rank") <= depth_in).drop("rank"), scores, *setting, **kw), depth_out)


def sweep(run: DataFrame, scores: DataFrame, grid: DataFrame) -> DataFrame:
    """All settings of a small grid(setting, tau_a, tau_s, alpha_q) at once: setting, qid, docno, doc_id, score, rank."""
    rows = run.drop("rank").crossJoin(F.broadcast(grid))
    out = rescore(rows, scores, F.col("tau_a"), F.col("tau_s"), F.col("alpha_q")).drop("tau_a", "tau_s", "alpha_q")
    return top_k(out, 1000, ["setting", "qid"])


def spam_density(run: DataFrame, scores: DataFrame, tau: float, column: str = "f_spam") -> DataFrame:
    """(depth, density): share of the results down to each depth, over all queries, at or above tau."""
    s = scores.select("doc_id", F.col(column).alias("_f"))
    by = run.join(s, "doc_id", "left").groupBy("rank").agg(F.sum((F.coalesce("_f", F.lit(0.0)) >= tau).cast("long")).alias("_bad"), F.count("*").alias("_all"))
    w = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)  # a row for each rank: at most the depth
    return by.select(F.col("rank").alias("depth"), F.round(F.sum("_bad").over(w) / F.sum("_all").over(w), ROUND).alias("density"))


def densest(run: DataFrame, scores: DataFrame, tau: float, column: str, depth: int = 2000, n: int = 5) -> DataFrame:
    s = scores.select("doc_id", F.col(column).alias("_f"))
    share = F.round(F.avg((F.coalesce("_f", F.lit(0.0)) >= tau).cast("double")), ROUND)
    return run.where(F.col("rank") <= depth).join(s, "doc_id", "left").groupBy("qid").agg(share.alias("density")).orderBy(F.desc("density"), "qid").limit(n)


def quality_by_rank(run: DataFrame, scores: DataFrame) -> DataFrame:
    """(rank, quality): mean over queries of the scores that there are."""
    return run.join(scores.select("doc_id", "f_quality"), "doc_id").groupBy("rank").agg(F.round(F.avg("f_quality"), ROUND).alias("quality"))


def trend(points: DataFrame, degree: int, x: str = "rank", y: str = "quality") -> DataFrame:
    """Least squares of degree 1 or 2 from power sums: one row c0, c1(, c2)."""
    X = F.col(x).cast("double")
    if degree == 1:
        return points.agg(F.round(F.regr_intercept(F.col(y), X), ROUND).alias("c0"), F.round(F.regr_slope(F.col(y), X), ROUND).alias("c1"))
    s = points.agg(*[F.sum(F.pow(X, F.lit(k))).alias(f"s{k}") for k in range(5)], *[F.sum(F.pow(X, F.lit(k)) * F.col(y)).alias(f"t{k}") for k in range(3)])

    def det(m):
        (a, b, c), (p, q, r), (u, v, w) = m
        return a * (q * w - r * v) - b * (p * w - r * u) + c * (p * v - q * u)

    c = F.col
    m = [[c("s0"), c("s1"), c("s2")], [c("s1"), c("s2"), c("s3")], [c("s2"), c("s3"), c("s4")]]
    t = [c("t0"), c("t1"), c("t2")]
    whole = det(m)
    parts = [det([[t[i] if j == k else m[i][j] for j in range(3)] for i in range(3)]) for k in range(3)]
    return s.select(*[F.round(p / whole, 4 if k == 0 else 6).alias(f"c{k}") for k, p in enumerate(parts)])
