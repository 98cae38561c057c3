"""Document partitions: assignment, local search, fusion, shared statistics, and the broker's cycle."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import search


def segment(how: str = "mod", n: int = 10) -> Column:
    """The document partition of a row of the collection: by id, or by source."""
    if how == "mod":
        return F.pmod(F.col("docno") - 1, F.lit(n)).cast("int")
    if how == "source":
        return F.pmod(F.regexp_extract("source", r"(\d+)$", 1).cast("int"), F.lit(n)).cast("int")
    raise ValueError(how)


def skewed_segment(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs with seg 1 for documents labelled low quality and 0 for the rest: the uneven case for fusion."""
    low = labels.where("quality = 0").select("doc_id").distinct().withColumn("_low", F.lit(1))
    return docs.join(low, "doc_id", "left").withColumn("seg", F.coalesce("_low", F.lit(0))).drop("_low")


def zscores(seg_runs: DataFrame, sigma_zero: str = "zero") -> DataFrame:
    """seg_runs with zscore: scores less the mean of all the segment's rows for the query, over their sample deviation.

    A segment with one hit, or with equal scores, has no deviation: 'zero' gives its
    hits 0, 'drop' leaves them out. Moments are summed by task, so no task holds a segment's hits.
    """
    # a row a query and segment
    moments = seg_runs.groupBy("qid", "seg").agg(F.avg("score").alias("_m"), F.stddev_samp("score").alias("_sd"))
    z = F.when(F.col("_sd") > 0, (F.col("score") - F.col("_m")) / F.col("_sd")).otherwise(F.lit(0.0) if sigma_zero == "zero" else F.lit(None))
    return seg_runs.join(F.broadcast(moments), ["qid", "seg"]).withColumn("zscore", F.round(z, search.ROUND)).where("zscore is not null").drop("_m", "_sd")


def fuse_zscore(seg_runs: DataFrame, k: int, sigma_zero: str = "zero") -> DataFrame:
    """Independent fusion: the segments' z-scores as one ranking."""
    return search.top_k(zscores(seg_runs.drop("rank"), sigma_zero), k, score="zscore")


def merge_scores(seg_runs: DataFrame, k: int) -> DataFrame:
    """Scores that compare across segments: sort again."""
    return search.top_k(seg_runs.drop("rank"), k)


def global_statistics(seg_terms: DataFrame, seg_stats: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(term, df, cf) and (n, c, avgdl) over all segments."""
    terms = seg_terms.groupBy("term").agg(F.sum("df").alias("df"), F.sum("cf").alias("cf"))
    stats = seg_stats.agg(F.sum("n").alias("n"), F.sum("c").alias("c")).withColumn("avgdl", F.col("c") / F.col("n"))
    return terms, stats


def propagate_statistics(seg_index: DataFrame, terms: DataFrame, stats: DataFrame) -> DataFrame:
    """A new version of the segments' indexes with global figures on each posting; terms join by key, as a vocabulary outgrows any broadcast."""
    gt = terms.withColumnsRenamed({"df": "gdf", "cf": "gcf"})
    return seg_index.join(gt, "term").crossJoin(F.broadcast(stats.select(F.col("n").alias("gn"), F.col("c").alias("gc"))))


def broker(rank_segment: Callable[[], DataFrame], merge: str, k: int, depth: int) -> DataFrame:
    """Scatter, rank by segment, gather, merge: one plan, S * depth rows a query in its last shuffle.

    Scores that compare need a segment's best `depth` only. Z-scores need the moments of
    all its hits, so fusion cuts nothing but its own result, to k.
    """
    runs = rank_segment()
    if merge == "zscore":
        return fuse_zscore(runs, k)
    return {"global": merge_scores, "raw": merge_scores}[merge](search.top_k(runs, max(depth, k), ["qid", "seg"]), k)


def search_tiers(scored: DataFrame, k: int) -> DataFrame:
    """Hits of the lowest tier first; a later tier only fills what is left of k."""
    w = Window.partitionBy("qid").orderBy("tier", F.desc("score"), "docno")
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
