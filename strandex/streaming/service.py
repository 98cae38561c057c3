"""Searchers as long-lived tasks: one streaming query a segment, a registry that says where each listens, a broker that merges.

A searcher reads query batches from its inbox, ranks them against its own segment's index,
which stays open, and writes hits to its outbox, both folders on the shared file system. It
is entered in the registry when it has started and leaves when it stops. The broker reads
the registry only: it sends a batch of queries to each searcher there, waits for all of
their answers and merges them.
"""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import analysis as an
from ..operators import merge, search
from ..session import scratch_path
from ..sources import store

INBOX = "request string, qid long, qpos int, term string, qtf int"
HITS = "request string, seg int, qid long, docno long, score double, rank int"


class Searchers:
    """Long-lived searchers over the segments of a store; close() ends them."""

    def __init__(self, segments: store.Segments, root: str, depth: int = 2000, statistics: tuple[DataFrame, DataFrame] | None = None, every: str = "200 milliseconds"):
        self.spark, self.root, self.depth = segments.spark, root, depth
        self.running: dict[int, StreamingQuery] = {}
        for (seg,) in sorted(segments.stats.select("seg").collect()):  # one row a segment
            self.running[seg] = self._start(seg, segments.alone(seg), statistics, every)
        # the registry counts once all of it is there
        places = [(s, f"{root}/inbox/seg={s}", f"{root}/outbox/seg={s}") for s in self.running]
        self.spark.createDataFrame(places, "seg int, inbox string, outbox string").withColumn("started_at", F.current_timestamp()).coalesce(1).write.json(f"{root}/registry")

    def _start(self, seg: int, index: store.Index, statistics, every: str) -> StreamingQuery:
        terms, stats = statistics or (index.terms, index.stats)
        inbox, outbox = f"{self.root}/inbox/seg={seg}", f"{self.root}/outbox/seg={seg}"
        self.spark.createDataFrame([], INBOX).write.mode("append").parquet(inbox)  # the folder has to be there

        def answer(batch: DataFrame, batch_id: int) -> None:
            hits = search.bm25(batch, index.postings.select("term", "docno", "tf", "dl"), index.lengths, stats, terms)
            asked = batch.select("request", "qid").distinct()
            top = search.top_k(hits, self.depth).join(F.broadcast(asked), "qid").select("request", F.lit(seg).alias("seg"), "qid", "docno", "score", "rank")
            top.write.mode("overwrite").parquet(f"{outbox}/batch={batch_id}")
            # an answer is known to be whole by its requests' names, written after it
            asked.select("request").distinct().coalesce(1).write.mode("overwrite").json(f"{outbox}-done/batch={batch_id}")

        stream = self.spark.readStream.schema(INBOX).parquet(inbox)
        return stream.writeStream.foreachBatch(answer).option("checkpointLocation", scratch_path(self.spark, f"searcher-{seg}")).trigger(processingTime=every).start()

    def close(self) -> None:
        for q in self.running.values():
            q.stop()


class Broker:
    """Sends queries to all registered searchers and merges what they return."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root
        self.registry = spark.read.schema("seg int, inbox string, outbox string, started_at timestamp").json(f"{root}/registry")

    def ask(self, queries: DataFrame, how: str, k: int, timeout: float = 120.0) -> DataFrame:
        """(qid, seg, docno, score or zscore, rank) of queries (qid, qpos, term, qtf), whose qids are theirs alone within the batch."""
        request = uuid.uuid4().hex
        places = self.registry.collect()
        rows = queries.select(F.lit(request).alias("request"), F.col("qid").cast("long"), F.col("qpos").cast("int"), "term", F.col("qtf").cast("int")).coalesce(1)
        for p in places:  # one write a searcher: a request is small
            rows.write.mode("append").parquet(p["inbox"])
        until = time.monotonic() + timeout
        while any(not self._answered(p["outbox"], request) for p in places):
            if time.monotonic() > until:
                raise TimeoutError(f"no answer from all of {len(places)} searchers in {timeout} s")
            time.sleep(0.1)
        hits = None
        for p in places:
            mine = self.spark.read.schema(HITS).option("recursiveFileLookup", "true").parquet(p["outbox"])
            hits = mine if hits is None else hits.unionByName(mine)
        mine = hits.where(F.col("request") == request).drop("request")
        return {"zscore": merge.fuse_zscore, "global": merge.merge_scores, "raw": merge.merge_scores}[how](mine, k)

    def _answered(self, outbox: str, request: str) -> bool:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{outbox}-done")
        if not path.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(path):
            return False
        done = self.spark.read.schema("request string").option("recursiveFileLookup", "true").json(f"{outbox}-done")
        return bool(done.where(F.col("request") == request).take(1))


def query_terms(queries: DataFrame) -> DataFrame:
    """(qid, qpos, term, qtf) of queries (qid, text)."""
    toks = queries.select("qid", F.posexplode(an.tokenize(F.col("text"))).alias("qpos", "term"))
    return toks.groupBy("qid", "term").agg(F.min("qpos").alias("qpos"), F.count("*").cast("int").alias("qtf"))
