"""Derived inputs on the given tables: query sets, judgements, runs, samples."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators import analysis as an
from .operators import index as ix
from .operators import measures, merge, pagescores, search
from .session import cut, scratch_path, scratch_paths, table
from .sources import rawpostings, store


_KEPT: dict[tuple[str, str, str], tuple] = {}


class Fixtures:
    """Lazily planned frames over one table set; everything reads the stored index."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def table(self, name: str) -> DataFrame:
        return table(self.spark, self.sf_dir, name)

    def kept(self, name: str, build, few: bool = True) -> DataFrame:
        """A derived table, written once an application and table set, then read; `few` rows go to one file, by a shuffle, as one task would else do all the work."""
        key = (self.spark.sparkContext.applicationId, self.sf_dir, name)
        if key not in _KEPT or _KEPT[key][0] not in scratch_paths(self.spark):
            df = build()
            path = scratch_path(self.spark, name)
            (df.repartition(1) if few else df).write.parquet(path)
            _KEPT[key] = (path, df.schema)
        path, schema = _KEPT[key]
        return self.spark.read.schema(schema).parquet(path)

    @cached_property
    def docs(self) -> DataFrame:
        return an.collection(self.spark, self.sf_dir)

    @cached_property
    def index(self) -> store.Index:
        return store.index_of(self.spark, self.sf_dir)

    @property
    def stats(self) -> DataFrame:
        return self.index.stats

    @property
    def counted(self) -> tuple[DataFrame, DataFrame, DataFrame]:
        """(postings, terms, statistics) of the collection: from its segments where only they are built, so that a query builds one index, not two."""
        if store.are_built(self.spark, self.sf_dir) and not store.is_built(self.spark, self.sf_dir):
            return self.seg_postings.drop("seg"), *merge.global_statistics(self.seg_terms, self.seg_stats)
        return self.index.postings.select("term", "docno", "tf", "dl"), self.index.terms, self.index.stats

    @cached_property
    def raw_path(self) -> str:
        """Raw postings files of the packed lists, written once an application and table set."""
        key = (self.spark.sparkContext.applicationId, self.sf_dir, "raw")
        if key not in _KEPT or _KEPT[key][0] not in scratch_paths(self.spark):
            path = scratch_path(self.spark, "raw")
            rawpostings.write_lists(ix.build_sorted(self.docs), path)
            _KEPT[key] = (path,)
        return _KEPT[key][0]

    @property
    def raw_directory(self) -> DataFrame:
        return rawpostings.directory(self.spark, self.raw_path)

    def fetch_raw(self, queries: DataFrame) -> DataFrame:
        """(term, docno, tf) of the queries' terms, fetched by byte offset."""
        return ix.decode_lists(search.only_terms(rawpostings.read_lists(self.spark, self.raw_path), queries))

    @cached_property
    def benchmark_terms(self) -> DataFrame:
        b = self.table("benchmark")
        return b.select(F.col("item_id").alias("qid"), F.explode(F.array_distinct(an.tokenize(F.col("text")))).alias("term"))

    @cached_property
    def relevant(self) -> DataFrame:
        """(qid, docno, doc_id): documents that hold a benchmark passage verbatim. The passages are the small, fixed side."""
        return self.kept("relevant", lambda: self.holding(self.table("benchmark").select(F.col("item_id").alias("qid"), F.col("text").alias("passage"))))

    def holding(self, passages: DataFrame) -> DataFrame:
        """(qid, docno, doc_id) of the documents that hold a passage (qid, passage) verbatim.

        Words inside a passage, with white space of it on both sides, are words of any text that
        holds it: the rarest one's postings name the documents that are compared. A
        passage without such words is compared with every document.
        """
        postings, terms, _ = self.counted
        inside = F.regexp_extract("passage", r"(?s)\s(.*)\s", 1)
        words = passages.select("qid", "passage", F.explode(F.array_distinct(an.tokenize(inside))).alias("term")).join(terms.select("term", "df"), "term", "left")
        w = Window.partitionBy("qid", "passage").orderBy(F.coalesce("df", F.lit(0)), "term")  # a row a word of a passage
        rarest = cut(words.withColumn("_r", F.row_number().over(w)).where("_r = 1").select("qid", "passage", "term"), "rarest")
        named = search.fetch(postings.select("term", "docno"), rarest, push=True).select("docno", "qid", "passage")
        found = self.docs.join(search.bounded(named), "docno").where(F.contains("text", "passage"))
        rest = passages.join(rarest.select("qid", "passage").distinct(), ["qid", "passage"], "left_anti")
        others = self.docs.join(search.bounded(rest), F.contains("text", "passage"))
        return found.select("qid", "docno", "doc_id").unionByName(others.select("qid", "docno", "doc_id"))

    @cached_property
    def qrels(self) -> DataFrame:
        return self.relevant.select("qid", "doc_id", F.lit(1).alias("rel"))

    def _by_rarity(self, of: DataFrame, group: str, n: int, low: tuple[int, int], high: tuple[int, int]) -> DataFrame:
        """of(group, term) cut to each group's n rarest terms, ties by term. Terms that low to high of all documents hold come first: a window of shares, which doesn't move with N."""
        _, terms, stats = self.counted
        t = of.join(terms, "term").crossJoin(F.broadcast(stats.select("n")))
        inside = (F.col("df") * low[1] >= F.col("n") * low[0]) & (F.col("df") * high[1] <= F.col("n") * high[0])
        w = Window.partitionBy(group).orderBy(F.when(inside, 0).otherwise(1), "df", "term")
        return t.withColumn("qpos", F.row_number().over(w) - 1).where(F.col("qpos") < n).select(group, "qpos", "term", F.lit(1).alias("qtf"))

    def rare_terms(self, n: int = 3, judged: bool = True) -> DataFrame:
        """(qid, qpos, term, qtf): of each item its n rarest terms, those in 5 to 40 % of all documents first."""
        t = self.benchmark_terms
        if judged:
            t = t.join(self.relevant.select("qid").distinct(), "qid", "left_semi")
        return self._by_rarity(t, "qid", n, (1, 20), (2, 5))

    @cached_property
    def hard(self) -> DataFrame:
        return self.kept("hard", self.rare_terms)

    @cached_property
    def asked(self) -> DataFrame:
        """(qid): all queries of the hard set."""
        return self.hard.select("qid").distinct()

    @cached_property
    def stop(self) -> DataFrame:
        """Two frequent words and the item's rarest term, as phrase queries that pruning bites on."""
        return self.kept("stop", self._stop)

    def _stop(self) -> DataFrame:
        frequent = self.spark.createDataFrame([(0, "the"), (1, "of")], "qpos int, term string")
        rare = self.rare_terms(1)
        return rare.select("qid").crossJoin(F.broadcast(frequent)).select("qid", "qpos", "term", F.lit(1).alias("qtf")).unionByName(
            rare.select("qid", F.lit(2).alias("qpos"), "term", "qtf")
        )

    def bm25(self, queries: DataFrame, by: list[str] = [], postings: DataFrame | None = None, terms=None, stats=None) -> DataFrame:  # noqa: B006
        i = self.index
        return search.bm25(queries, i.postings.select("term", "docno", "tf", "dl") if postings is None else postings, i.lengths, stats or i.stats, terms or i.terms, by=by)

    # --- segments: each its own index, built from its own documents ---

    @cached_property
    def segments(self) -> store.Segments:
        return store.segments_of(self.spark, self.sf_dir)

    @property
    def seg_postings(self) -> DataFrame:
        return self.segments.postings.select("term", "docno", "tf", "dl", "seg")

    @property
    def seg_terms(self) -> DataFrame:
        return self.segments.terms

    @property
    def seg_stats(self) -> DataFrame:
        return self.segments.stats

    def segment_run(self, model: str, scope: str) -> DataFrame:
        """(qid, seg, docno, score) of the hard queries with local or global figures."""
        s = self.segments  # first, as the queries' terms are then counted in it
        terms, stats = (self.seg_terms, self.seg_stats) if scope == "local" else merge.global_statistics(self.seg_terms, self.seg_stats)
        f = search.bm25 if model == "bm25" else search.query_likelihood
        return f(self.hard, self.seg_postings, s.lengths, stats, terms, by=["seg"])

    def merged(self, model: str, how: str, k: int = 1000, depth: int = 2000) -> DataFrame:
        scope = "global" if how == "global" else "local"
        return merge.broker(lambda: self.segment_run(model, scope), how, k, depth)

    def as_run(self, ranked: DataFrame, score: str = "score") -> DataFrame:
        return ranked.select("qid", "docno", (F.col("docno") - 1).alias("doc_id"), F.col(score).alias("score"), "rank")

    def run(self, how: str, model: str = "bm25", k: int = 1000) -> DataFrame:
        """A merged run of the hard queries, how being 'global' or 'zscore'."""
        return self.as_run(self.merged(model, how, k), "zscore" if how == "zscore" else "score")

    @cached_property
    def run_global(self) -> DataFrame:
        return self.run("global")

    @cached_property
    def run_fusion(self) -> DataFrame:
        return self.run("zscore")

    # what is filtered and re-scored: twice as deep as what is returned

    @cached_property
    def deep_global(self) -> DataFrame:
        return self.run("global", k=2000)

    @cached_property
    def deep_fusion(self) -> DataFrame:
        return self.run("zscore", k=2000)

    # --- page scores ---

    @cached_property
    def _learned(self) -> DataFrame:
        return self.kept("scores", lambda: pagescores.learned_scores(self.docs, self.table("labels"), self.counted[0]), few=False)

    @cached_property
    def all_scores(self) -> DataFrame:
        """Scores of all documents, kept: what re-scores a run doesn't score pages again."""
        return pagescores.page_scores(self._learned)

    @cached_property
    def scores(self) -> DataFrame:
        """Scores of documents of 100 characters or more: a provider that leaves short pages out."""
        return pagescores.page_scores(self._learned.where("length >= 100"))

    @cached_property
    def pages_known(self) -> DataFrame:
        return pagescores.known_pages(self.table("labels"))

    @cached_property
    def clean_qrels(self) -> DataFrame:
        """Judgements without pages that held-out labels call bad: labels that no score has learnt from."""
        return self.qrels.join(self.pages_known.where("held and (q = 0 or t = 1)"), "doc_id", "left_anti")

    @cached_property
    def collection_b(self) -> DataFrame:
        """docnos of the sources with the larger shares of good pages among the labels that scores learn from: the better half of all sources, as a crawl from good seeds would be."""
        known = self.pages_known.where("not held and q is not null")
        share = self.docs.select("doc_id", "source").join(known, "doc_id").groupBy("source").agg(F.round(F.avg(F.col("q").cast("double")), 6).alias("share"))
        place = F.row_number().over(Window.orderBy(F.desc("share"), "source"))  # a row a source
        better = share.withColumn("_r", place).withColumn("_n", F.count("*").over(Window.partitionBy())).where("_r * 2 <= _n")
        return self.docs.join(better.select("source"), "source", "left_semi").select("docno")

    def ranked(self, collection: str) -> DataFrame:
        """bm25 to depth 2000 over collection 'a' (all) or 'b' (the cleaner part, with its own index and figures)."""
        if collection == "a":
            return self.as_run(search.top_k(self.bm25(self.hard), 2000))
        i = self.index
        post = i.postings.select("term", "docno", "tf", "dl").join(self.collection_b, "docno", "left_semi")
        lengths = i.lengths.join(self.collection_b, "docno", "left_semi")
        stats = lengths.agg(F.count("*").alias("n"), F.sum("dl").alias("c")).withColumn("avgdl", F.col("c") / F.col("n"))
        return self.as_run(search.top_k(search.bm25(self.hard, post, lengths, stats, an.term_statistics(post)), 2000))

    # --- topics that bad pages compete on ---

    @cached_property
    def bad_pages(self) -> DataFrame:
        return self.pages_known.where("q = 0 or t = 1").select("doc_id")

    @cached_property
    def topics(self) -> DataFrame:
        """(qid, qpos, term, qtf): of every bad page its two rarest terms, those in 2 to 20 % of all documents first."""
        def build():
            of_bad = self.index.postings.select("term", (F.col("docno") - 1).alias("qid")).join(self.bad_pages.withColumnRenamed("doc_id", "qid"), "qid", "left_semi")
            return self._by_rarity(of_bad, "qid", 2, (1, 50), (1, 5))

        return self.kept("topics", build, few=False)

    @cached_property
    def topic_ids(self) -> DataFrame:
        return self.topics.select("qid").distinct()

    @cached_property
    def topic_qrels(self) -> DataFrame:
        """Held-out pages labelled clean that hold a term of the query: no score has learnt from a judged page."""
        clean = self.pages_known.where("held and q = 1 and t = 0").select("doc_id")
        judged = self.index.postings.select("term", (F.col("docno") - 1).alias("doc_id")).join(clean, "doc_id", "left_semi")
        return judged.join(search.bounded(self.topics), "term").select("qid", "doc_id").distinct().withColumn("rel", F.lit(1))

    def topic_hits(self, k: int = 1000) -> DataFrame:
        return self.as_run(search.top_k(self.bm25(self.topics), k))

    @cached_property
    def topic_run(self) -> DataFrame:
        return self.topic_hits()

    @cached_property
    def topic_deep(self) -> DataFrame:
        return self.topic_hits(2000)

    @cached_property
    def topic_fusion_deep(self) -> DataFrame:
        local = search.bm25(self.topics, self.seg_postings, self.index.lengths, self.seg_stats, self.seg_terms, by=["seg"])
        return self.as_run(merge.fuse_zscore(search.top_k(local, 2000, ["qid", "seg"]), 2000), "zscore")

    # --- English pages, where frequent words fall under the published idf threshold ---

    @cached_property
    def english(self) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
        """Postings, lengths, terms and statistics of the English documents."""
        keep = self.docs.where("lang = 'en'").select("docno")
        post = self.kept("english", lambda: self.index.postings.join(keep, "docno", "left_semi"), few=False)
        lengths = self.index.lengths.join(keep, "docno", "left_semi")
        stats = lengths.agg(F.count("*").alias("n"), F.sum("dl").alias("c")).withColumn("avgdl", F.col("c") / F.col("n"))
        return post, lengths, an.term_statistics(post), stats

    def phrase_runs(self) -> dict[str, DataFrame]:
        """The four runs of the pruning experiment: bm25, query likelihood, phrase model, pruned phrase model (idf under 0.12)."""
        post, lengths, terms, stats = self.english
        rows = post.select("term", "docno", "tf", "dl")
        c = search.cliques(self.stop)
        scored = {
            "bm25": lambda: search.bm25(self.stop, rows, lengths, stats, terms), "ql": lambda: search.query_likelihood(self.stop, rows, lengths, stats, terms),
            "mrf": lambda: search.mrf(c, post, lengths, stats), "mrf_pruned": lambda: search.mrf(self.kept("cliques-english", lambda: search.prune_cliques(c, terms, stats, 0.12)), post, lengths, stats),
        }
        out = {}
        for name, f in scored.items():
            out[name] = self.kept(f"phrase-{name}", lambda f=f: self.as_run(search.top_k(f(), 1000)), few=False)
        return out

    @cached_property
    def phrase_sample(self) -> DataFrame:
        """(qid, doc_id, rel, incl_prob): the four runs' pool, in strata by best rank with probabilities 1, .5 and .2, drawn by a fixed hash."""
        pool = None
        for run in self.phrase_runs().values():
            r = run.select("qid", "doc_id", "rank")
            pool = r if pool is None else pool.unionByName(r)
        pool = pool.groupBy("qid", "doc_id").agg(F.min("rank").alias("best"))
        p = F.when(F.col("best") <= 10, 1.0).when(F.col("best") <= 100, 0.5).otherwise(0.2)
        drawn = pool.withColumn("incl_prob", p).where((F.col("qid") * 7919 + F.col("doc_id") * 104729) % 1000 < F.col("incl_prob") * 1000)
        return drawn.join(self.qrels, ["qid", "doc_id"], "left").select("qid", "doc_id", F.coalesce("rel", F.lit(0)).alias("rel"), "incl_prob")

    # --- complete judgements from vectors ---

    @cached_property
    def vec_queries(self) -> DataFrame:
        w = Window.partitionBy("label").orderBy("vec_id")
        return self.table("embeddings").withColumn("_n", F.row_number().over(w)).where("_n <= 5").select(F.col("vec_id").alias("qid"), F.col("embedding").alias("q"), F.col("label").alias("ql"))

    @cached_property
    def run_vec(self) -> DataFrame:
        e = self.table("embeddings").select(F.col("vec_id").alias("doc_id"), "embedding", "label")
        pairs = e.join(F.broadcast(self.vec_queries), F.col("doc_id") != F.col("qid"))  # 5 queries a label

        def norm(c):
            return F.sqrt(F.aggregate(c, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")))

        dot = F.aggregate(F.zip_with("embedding", "q", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda a, x: a + x)
        s = pairs.select("qid", "doc_id", F.round(dot / norm("embedding") / norm("q"), 6).alias("score"), (F.col("label") == F.col("ql")).cast("int").alias("rel"))
        w = Window.partitionBy("qid").orderBy(F.desc("score"), "doc_id")
        return s.withColumn("rank", F.row_number().over(w))

    @cached_property
    def qrels_vec(self) -> DataFrame:
        return self.run_vec.where("rel = 1").select("qid", "doc_id", "rel")

    @cached_property
    def sample(self) -> DataFrame:
        """(qid, doc_id, rel, incl_prob): strata by rank with probabilities 1, .5 and .2, drawn by a fixed hash."""
        p = F.when(F.col("rank") <= 10, 1.0).when(F.col("rank") <= 100, 0.5).otherwise(0.2)
        draw = (F.col("qid") * 7919 + F.col("doc_id") * 104729) % 1000
        return self.run_vec.withColumn("incl_prob", p).where(draw < F.col("incl_prob") * 1000).select("qid", "doc_id", "rel", "incl_prob")

    @cached_property
    def prior(self) -> DataFrame:
        return measures.relevance_prior(self.run_vec, self.sample)
