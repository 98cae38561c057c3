"""The experiments, re-expressed on the given tables: python -m strandex.workloads SF_DIR [W1 W2 ...] prints their tables."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .fixtures import Fixtures
from .operators import index as ix
from .operators import measures, merge, search
from .operators import pagescores as ps
from .session import scratch_path
from .sources import store


def _run_time(df: DataFrame) -> float:
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return round(time.perf_counter() - t, 3)


def _mean(df: DataFrame, *cols: str) -> dict[str, float]:
    return {c: round(v or 0.0, 4) for c, v in df.agg(*[F.avg(c).alias(c) for c in cols]).first().asDict().items()}


def w1(x: Fixtures, trials: int = 3) -> list[dict]:
    """Each build: seconds (mean, least, most of `trials`), documents a second."""
    n = x.docs.count()
    builds = {
        "buffered": lambda: ix.build_buffered(x.docs), "sorted_marker": lambda: ix.build_sorted(x.docs, "marker"), "sorted_join": lambda: ix.build_sorted(x.docs, "join"),
        "sorted_buffer": lambda: ix.build_sorted(x.docs, "buffer"), "positional": lambda: ix.build_positional(x.docs), "local_merge": lambda: ix.build_local_merge(x.docs),
        "partial_lists": lambda: ix.build_partial_lists(x.docs), "doc_partitioned": lambda: ix.build_doc_partitioned(x.docs), "external_sort": lambda: ix.build_external_sort(x.docs),
        "blocked": lambda: ix.build_blocked(x.docs),
    }
    out = []
    for name, f in builds.items():
        mean, least, most = measures.timed(f, trials)
        out.append({"build": name, "seconds": round(mean, 2), "least": round(least, 2), "most": round(most, 2), "docs_per_second": round(n / mean)})
    bits = ix.build_sorted(x.docs, "marker").agg(F.sum("bits")).first()[0]
    held = x.raw_directory.agg(F.sum("size")).first()[0]
    out.append({"packed_bytes": bits // 8, "bytes_per_doc": round(bits / 8 / n, 1), "raw_file_bytes": held})
    return out


def w2(x: Fixtures, trials: int = 3, sets: tuple[str, ...] = ("short", "long")) -> list[dict]:
    """Seconds a query by model and by where the lists come from, and the ratios: BENCH_CPUS=1 for the table's condition of one core.

    'raw' fetches lists by byte offset from the shared file system, 'files' scans the
    pruned table there, 'export' is a copy and 'cached' is held in memory.
    """
    i, q = x.index, x.hard
    n = q.select("qid").distinct().count()
    cached = i.postings.select("term", "docno", "tf", "dl").persist()
    cached.count()
    copy = store.export_index(i, scratch_path(x.spark, "w2"))
    terms_of = {"short": q, "long": x.benchmark_terms.join(i.terms, "term", "left_semi").withColumn("qtf", F.lit(1))}
    out, took = [], {}
    for size in sets:
        terms = terms_of[size]
        count = n if size == "short" else terms.select("qid").distinct().count()
        lists = {
            "raw": lambda: x.fetch_raw(terms), "files": lambda: search.only_terms(i.postings, terms).select("term", "docno", "tf", "dl"),
            "export": lambda: search.only_terms(copy.postings, terms).select("term", "docno", "tf", "dl"), "cached": lambda: cached,
        }
        for via, post in lists.items():
            for model, f in (("bm25", search.bm25), ("ql", search.query_likelihood)):
                def ask():
                    return search.top_k(f(terms, post(), i.lengths, i.stats, i.terms), 2000)

                _run_time(ask())  # once unmeasured: code is compiled and files are in the system's cache for all alike
                mean, least, most = measures.timed(ask, trials)
                took[size, via, model] = mean / count
                out.append({"queries": size, "via": via, "model": model, "sec_per_query": round(mean / count, 4), "least": round(least / count, 4), "most": round(most / count, 4)})
        for model in ("bm25", "ql"):
            out.append({"queries": size, "ratio": "shared file system over local copy", "model": model, "value": round(took[size, "files", model] / took[size, "export", model], 3)})
        out.append({"queries": size, "ratio": "ql over bm25, raw lists", "value": round(took[size, "raw", "ql"] / took[size, "raw", "bm25"], 3)})
    cached.unpersist()
    return out


def _runs(x: Fixtures) -> dict[str, DataFrame]:
    return {"bm25_global": x.run_global, "bm25_fusion": x.run_fusion, "ql_global": x.run("global", "ql"), "ql_fusion": x.run("zscore", "ql")}


def w3(x: Fixtures) -> list[dict]:
    return [{"run": k} | _mean(measures.precision_at(r, x.qrels, queries=x.asked), "p5", "p10") for k, r in _runs(x).items()]


def w4(x: Fixtures) -> list[dict]:
    """Filtered and re-scored runs against their bases: precision, gain, two-sided p and its mark. No score has learnt from a judged page."""
    out = []
    known, topics = x.clean_qrels, x.topic_qrels
    for name, run, setting, qrels, scores, asked in (
        ("fusion_moderate", x.deep_fusion, ps.MODERATE, known, x.scores, x.asked), ("global_conservative", x.deep_global, ps.CONSERVATIVE, known, x.scores, x.asked),
        ("global_moderate", x.deep_global, ps.MODERATE, known, x.scores, x.asked), ("topics_fusion_moderate", x.topic_fusion_deep, ps.MODERATE, topics, x.all_scores, x.topic_ids),
        ("topics_global_conservative", x.topic_deep, ps.CONSERVATIVE, topics, x.all_scores, x.topic_ids), ("topics_global_moderate", x.topic_deep, ps.MODERATE, topics, x.all_scores, x.topic_ids),
    ):
        new_run = ps.postprocess(run, scores, setting)
        base, new = measures.precision_at(run, qrels, queries=asked), measures.precision_at(new_run, qrels, queries=asked)
        p = measures.wilcoxon(base, new, "p10", measures.EXACT_UP_TO).withColumn("mark", measures.marks(F.col("p"))).first()
        moved = run.select("qid", "docno", F.col("rank").alias("old")).join(new_run.select("qid", "docno", "rank"), ["qid", "docno"]).where("old <= 10 and rank <> old").count()
        gain = measures.relative_gain(base, new, "p10").first()["gain"]
        out.append({"run": name} | _mean(new, "p5", "p10") | {"base_p10": _mean(base, "p10")["p10"], "gain": gain, "n": p["n"], "p": p["p"], "mark": p["mark"], "top10_moved": moved})
    return out


def w5(x: Fixtures) -> list[dict]:
    base = measures.precision_at(x.topic_run, x.topic_qrels, queries=x.topic_ids)
    new = measures.precision_at(ps.postprocess(x.topic_deep, x.all_scores, ps.MODERATE), x.topic_qrels, queries=x.topic_ids)
    return [r.asDict() for r in measures.most_improved(base, new, "p10").collect()]


def w6(x: Fixtures) -> list[dict]:
    """bm25, query likelihood, phrase model and pruned phrase model on English pages: exact measures, and sampled and expected ones from a sample of their pool."""
    runs, sample = x.phrase_runs(), x.phrase_sample
    full = measures.precision_at(runs["mrf"], x.qrels, queries=x.asked)
    out = []
    for name, run in runs.items():
        each = measures.precision_at(run, x.qrels, queries=x.asked)
        expected = measures.expected(run, measures.relevance_prior(run, sample))
        row = {"run": name} | _mean(measures.average_precision(run, x.qrels), "ap") | _mean(measures.r_precision(run, x.qrels), "rprec") | _mean(measures.ndcg(run, x.qrels), "ndcg")
        row |= _mean(each, "p5", "p10", "p30") | _mean(measures.sampled_map(run, sample), "sap") | _mean(measures.sampled_rprec(run, sample), "srprec") | _mean(measures.sampled_p(run, sample), "sp")
        p = measures.wilcoxon(full, each, "p10", measures.EXACT_UP_TO).first()
        out.append(row | _mean(expected, "ep5", "ep10", "eap") | {"p_against_mrf": p["p"]})
    v = measures.expected(x.run_vec, x.prior)
    truth = measures.average_precision(x.run_vec, x.qrels_vec)
    out.append({"run": "vectors: estimators against truth"} | _mean(truth, "ap") | _mean(measures.sampled_map(x.run_vec, x.sample), "sap") | _mean(v, "eap", "ep5", "ep10", "erprec"))
    learned = measures.expected(x.run_vec, measures.learned_prior(measures.fit_relevance_prior(x.run_vec, x.sample), x.run_vec, x.sample))
    out.append({"run": "vectors: expected values with a learned prior"} | _mean(learned, "eap", "ep5", "ep10", "erprec"))
    return out


def w7(x: Fixtures, trials: int = 3) -> list[dict]:
    """What pruning at query time saves on queries with frequent words."""
    post, lengths, terms, stats = x.english
    post = post.persist()
    post.count()
    c = search.cliques(x.stop)
    pruned = x.kept("cliques-english", lambda: search.prune_cliques(c, terms, stats, 0.12))
    n = x.stop.select("qid").distinct().count()
    out = []
    for name, cl in (("full", c), ("pruned", pruned)):
        mean, _, _ = measures.timed(lambda: search.top_k(search.mrf(cl, post, lengths, stats), 1000), trials)
        read = cl.where("kind = 'term'").join(terms.withColumnRenamed("term", "a"), "a").agg(F.sum("df")).first()[0]
        out.append({"cliques": name, "n": cl.count(), "postings": read, "sec_per_query": round(mean / n, 4)})
    post.unpersist()
    return out


def w8(x: Fixtures) -> list[dict]:
    """Spam density by depth, both collections, at a few depths."""
    out = []
    for c in "ab":
        d = {r.depth: r.density for r in ps.spam_density(x.ranked(c), x.scores, 0.75).collect()}
        out.append({"collection": c} | {f"d{k}": d.get(k) for k in (1, 5, 10, 50, 100, 200)})
    return out


def w9(x: Fixtures) -> list[dict]:
    return [{"collection": c, "kind": k, "densest": [round(r.density, 4) for r in ps.densest(x.ranked(c), x.scores, 0.75, f"f_{k}").collect()]} for c in "ab" for k in ("spam", "adult")]


def w10(x: Fixtures) -> list[dict]:
    return [{"collection": c, "degree": d} | ps.trend(ps.quality_by_rank(x.ranked(c), x.scores), d).first().asDict() for c, d in (("a", 2), ("b", 1))]


def w11(x: Fixtures) -> list[dict]:
    from .catalog import QUERIES

    return [r.asDict() for r in QUERIES["w11_two_segments"](x.spark, x.sf_dir).collect()]


def w12(x: Fixtures) -> list[dict]:
    from .catalog import QUERIES

    return [r.asDict() for r in QUERIES["global_equals_single"](x.spark, x.sf_dir).collect()]


def w13(x: Fixtures) -> list[dict]:
    """A few very long lists, grown by replication: the buffered build against sorted and blocked ones."""
    out = []
    base = x.table("events").groupBy(F.col("event_type").alias("term"), (F.col("user_id") + 1).alias("docno")).agg(F.count("*").alias("tf"))
    span = (base.agg(F.max("docno")).first()[0] or 0) + 1
    for k in (10, 100, 1000):
        post = base.crossJoin(F.broadcast(x.spark.range(k).withColumnRenamed("id", "r"))).select("term", (F.col("docno") + F.col("r") * span).alias("docno"), "tf")
        by_df = post.withColumn("df", F.lit(span * k).cast("long"))
        row = {"copies": k, "postings": post.count()}
        row["buffered"] = _run_time(post.groupBy("term").agg(F.sort_array(F.collect_list(F.struct("docno", "tf"))).alias("p")))
        row["sorted"] = _run_time(ix.encode_sorted(ix.by_term_docno(by_df), span * k + 1))
        blocks = by_df.withColumn("block", F.shiftright("docno", 12)).repartition("term", "block").sortWithinPartitions("term", "block", "docno")
        row["blocked"] = _run_time(ix.encode_sorted(blocks.withColumn("term", F.concat_ws("/", "term", "block")), span * k + 1))
        out.append(row)
    return out


def w14(x: Fixtures) -> list[dict]:
    out = [{"policy": "coverage"} | ps.coverage(x.run_global, x.scores).first().asDict()]
    for missing in ("neutral", "drop"):
        out.append({"policy": missing} | _mean(measures.precision_at(ps.postprocess(x.deep_global, x.scores, ps.MODERATE, missing=missing), x.clean_qrels, queries=x.asked), "p5", "p10"))
    return out


def rank_shift(x: Fixtures) -> DataFrame:
    """How far ranks move when z-scores are re-scored, by how near to zero the score is."""
    new = ps.rescore(x.run_fusion.drop("rank"), x.scores, 1.1, 1.1, 0.25)
    w = Window.partitionBy("qid").orderBy(F.desc("score"), "docno")
    n = new.withColumn("new", F.row_number().over(w)).select("qid", "docno", "new")
    return x.run_fusion.join(n, ["qid", "docno"]).groupBy(F.floor(F.abs("score") * 2).alias("half_units")).agg(F.avg(F.abs(F.col("new") - F.col("rank"))).alias("moved"), F.count("*").alias("n"))


ALL = {f"W{i}": f for i, f in enumerate((w1, w2, w3, w4, w5, w6, w7, w8, w9, w10, w11, w12, w13, w14), 1)}


def session(cores: int | str) -> SparkSession:
    from .session import local_session

    return local_session(cores)


def main(args: list[str]) -> None:
    spark = session(os.environ.get("BENCH_CPUS", "*"))
    x = Fixtures(spark, args[0])
    for name in args[1:] or ALL:
        for row in ALL[name](x):
            print(name, json.dumps(row), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
