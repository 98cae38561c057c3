"""Query evaluation: list fetching, bm25, query likelihood, the phrase model, strategies and top k."""

from __future__ import annotations

import heapq

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut
from . import analysis as an

ROUND = 6  # scores are ranked as rounded, ties by docno, so that runs compare across engines


def d(x: float) -> Column:
    return F.lit(float(x))


def idf(n: Column, df: Column, kind: str = "plus1") -> Column:
    classic = F.log((n - df + d(0.5)) / (df + d(0.5)))
    if kind == "classic":
        return classic
    if kind == "floored":
        return F.greatest(d(0), classic)
    return F.log(d(1) + (n - df + d(0.5)) / (df + d(0.5)))


def bm25_part(tf: Column, dl: Column, n: Column, avgdl: Column, df: Column, qtf: Column, k1: float = 0.5, b: float = 0.3, kind: str = "plus1") -> Column:
    return qtf * idf(n, df, kind) * tf * d(k1 + 1) / (tf + d(k1) * (d(1 - b) + d(b) * dl / avgdl))


#: Rows of a query set that are broadcast; beyond it the join is shuffled.
BROADCAST_ROWS = 1_000_000


def bounded(df: DataFrame, counted: DataFrame | None = None, most: int | None = None) -> DataFrame:
    """df as the broadcast side if it (or a frame that bounds it) has few rows by count, else as it is."""
    most = BROADCAST_ROWS if most is None else most
    few = (df if counted is None else counted).limit(most + 1).count() <= most
    return F.broadcast(df) if few else df


def few_terms(query_terms: DataFrame, most: int = 1000) -> list[str] | None:
    """The distinct terms if there are few: then the scan can skip row groups by them."""
    got = [r[0] for r in query_terms.select("term").distinct().limit(most + 1).collect()]
    return got if len(got) <= most else None


def only_terms(index: DataFrame, query_terms: DataFrame, most: int = 1000) -> DataFrame:
    """index with the scan told a few terms to look for; of many terms it stays as it is, and the join finds them."""
    terms = few_terms(query_terms, most)
    return index if terms is None else index.where(F.col("term").isin(terms)) if terms else index.limit(0)


def fetch(index: DataFrame, query_terms: DataFrame, push: bool = False) -> DataFrame:
    """Lists of the queries' terms, once for each (query, term): qid, term, qtf, docno, tf, ...

    Query batches of a counted size are the broadcast side; push adds an IN list for the scan.
    """
    if push:
        index = only_terms(index, query_terms)
    return index.join(bounded(query_terms), "term")


def with_lengths(postings: DataFrame, lengths: DataFrame) -> DataFrame:
    """postings with dl: their own where the index holds it, else by a join on docno."""
    return postings if "dl" in postings.columns else postings.join(lengths.select("docno", "dl"), "docno")


def bm25(query_terms: DataFrame, index: DataFrame, lengths: DataFrame, stats: DataFrame, terms: DataFrame, k1: float = 0.5, b: float = 0.3, kind: str = "plus1", by: list[str] = []) -> DataFrame:  # noqa: B006
    """(by..., qid, docno, score). stats and terms hold global figures, or a segment's own if they have `by` columns.

    Statistics meet the few query terms before any posting is touched; partial sums
    are combined before their one shuffle.
    """
    local = [c for c in by if c in terms.columns]
    q = query_terms.join(terms.select(*local, "term", "df"), "term")
    q = q.join(F.broadcast(stats.select(*[c for c in by if c in stats.columns], "n", "avgdl")), [c for c in by if c in stats.columns and c in local] or None) if local else q.crossJoin(F.broadcast(stats.select("n", "avgdl")))
    got = with_lengths(index.join(bounded(q, query_terms), [*local, "term"]), lengths)
    part = bm25_part(F.col("tf"), F.col("dl"), F.col("n"), F.col("avgdl"), F.col("df"), F.col("qtf"), k1, b, kind)
    return got.groupBy(*by, "qid", "docno").agg(F.round(F.sum(part), ROUND).alias("score"))


def query_likelihood(query_terms: DataFrame, index: DataFrame, lengths: DataFrame, stats: DataFrame, terms: DataFrame, mu: float = 1000, form: str = "sparse", by: list[str] = []) -> DataFrame:  # noqa: B006
    """Dirichlet-smoothed log likelihood of documents with a query term; terms unknown to the collection are dropped.

    sparse: matched postings plus a length part and a constant. dense: every query
    term for every candidate, the check.
    """
    local = [c for c in by if c in terms.columns]
    q = query_terms.join(terms.select(*local, "term", "cf"), "term").where("cf > 0")
    if local:
        q = q.join(F.broadcast(stats.select(*local, "c")), local)
    else:
        q = q.crossJoin(F.broadcast(stats.select("c")))
    got = index.join(bounded(q, query_terms), [*local, "term"])
    if form == "sparse":
        part = F.col("qtf") * F.log(d(1) + F.col("tf") * F.col("c") / (d(mu) * F.col("cf")))
        some = with_lengths(got, lengths).groupBy(*by, "qid", "docno").agg(F.sum(part).alias("_p"), F.max("dl").alias("dl"))
        whole = q.groupBy(*local, "qid").agg(F.sum("qtf").alias("_m"), F.sum(F.col("qtf") * F.log(F.col("cf") / F.col("c"))).alias("_k"))
        out = some.join(bounded(whole, query_terms), [*local, "qid"])
        return out.select(*by, "qid", "docno", F.round(F.col("_p") + F.col("_m") * F.log(d(mu) / (F.col("dl") + d(mu))) + F.col("_k"), ROUND).alias("score"))
    pairs = got.select(*by, "qid", "docno").distinct().join(bounded(q, query_terms), [*local, "qid"])
    grid = pairs.join(index.select("term", "docno", "tf"), ["term", "docno"], "left").join(lengths.select("docno", "dl"), "docno")  # the check reads lengths apart
    part = F.col("qtf") * F.log((F.coalesce(F.col("tf"), F.lit(0)) + d(mu) * F.col("cf") / F.col("c")) / (F.col("dl") + d(mu)))
    return grid.groupBy(*by, "qid", "docno").agg(F.round(F.sum(part), ROUND).alias("score"))


def top_k(scored: DataFrame, k: int, by: list[str] = ["qid"], score: str = "score") -> DataFrame:  # noqa: B006
    """With rank, the k best of each group; Spark prunes by group before the shuffle."""
    w = Window.partitionBy(*by).orderBy(F.desc(score), "docno")
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def term_at_a_time(query_terms: DataFrame, index: DataFrame, lengths: DataFrame, stats: DataFrame, terms: DataFrame) -> DataFrame:
    """Accumulators folded term by term: one join for each place in a query. The baseline."""
    q = query_terms.join(F.broadcast(terms.select("term", "df")), "term").crossJoin(F.broadcast(stats.select("n", "avgdl")))
    q = q.withColumn("_at", F.row_number().over(Window.partitionBy("qid").orderBy("term"))).cache()
    most = q.agg(F.max("_at")).first()[0] or 0
    total = None
    for i in range(1, most + 1):
        part = bm25_part(F.col("tf"), F.col("dl"), F.col("n"), F.col("avgdl"), F.col("df"), F.col("qtf"))
        one = with_lengths(fetch(index, q.where(F.col("_at") == i)), lengths).select("qid", "docno", part.alias("_s"))
        if total is None:
            total = one.withColumnRenamed("_s", "_t")
        else:
            total = total.join(one, ["qid", "docno"], "full").select("qid", "docno", (F.coalesce("_t", d(0)) + F.coalesce("_s", d(0))).alias("_t"))
    if total is None:
        return bm25(query_terms, index, lengths, stats, terms)  # no query, no place: no rows
    return total.select("qid", "docno", F.round("_t", ROUND).alias("score"))


def document_at_a_time(query_terms: DataFrame, index: DataFrame, lengths: DataFrame, stats: DataFrame, terms: DataFrame, k: int, segments: int = 8) -> DataFrame:
    """Each segment reads a query's postings in the order of documents and keeps k hits: (qid, docno, score).

    Documents are dealt to `segments` parts (as many as are wanted: tasks grow with
    it); the shuffle merges the lists by document, and the reader holds one document's sum
    and a heap of k hits, whatever the lists' length.
    """
    q = query_terms.join(F.broadcast(terms.select("term", "df")), "term").crossJoin(F.broadcast(stats.select("n", "avgdl")))
    part = bm25_part(F.col("tf"), F.col("dl"), F.col("n"), F.col("avgdl"), F.col("df"), F.col("qtf"))
    got = with_lengths(index.join(bounded(q, query_terms), "term"), lengths).select("qid", "term", "docno", part.alias("part"))
    merged = got.repartition(segments, "docno").sortWithinPartitions("qid", "docno", "term")

    def run(batches):
        heap: list[tuple[float, int]] = []
        qid, now, total = None, None, 0.0

        def offer():
            if now is not None:
                heapq.heappush(heap, (round(total, ROUND), -now))
                if len(heap) > k:
                    heapq.heappop(heap)

        def hits():
            rows = [(qid, -n, s) for s, n in heapq.nlargest(k, heap)]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.float64()))], names=["qid", "docno", "score"])

        for b in batches:
            for x, n, p in zip(*(b.column(c).to_pylist() for c in ("qid", "docno", "part"))):
                if x != qid or n != now:
                    offer()
                    now, total = n, 0.0
                if x != qid:
                    if heap:
                        yield hits()
                    qid, heap = x, []
                total += p
        offer()
        if heap:
            yield hits()

    return merged.select("qid", "docno", "part").mapInArrow(run, "qid long, docno long, score double")


def scan(query_terms: DataFrame, docs: DataFrame) -> DataFrame:
    """bm25 from raw text, with no index: the check."""
    toks = an.tokens(docs)
    lengths = an.document_lengths(toks)
    n = docs.agg(F.count("*").alias("n"))
    stats = n.crossJoin(lengths.agg(F.sum("dl").alias("c"))).withColumn("avgdl", F.col("c") / F.col("n"))
    wanted = toks.join(F.broadcast(query_terms.select("term").distinct()), "term", "left_semi")
    post = an.term_frequencies(wanted)
    return bm25(query_terms, post, lengths, stats, post.groupBy("term").agg(F.count("*").alias("df")))


# --- phrase model ----------------------------------------------------------------------------------

WEIGHTS = {"term": 0.82, "ordered": 0.09, "unordered": 0.09}


def cliques(query_terms: DataFrame) -> DataFrame:
    """(qid, kind, a, b): single terms, and for each two neighbours in a query an ordered and an unordered pair."""
    w = Window.partitionBy("qid").orderBy("qpos")
    two = query_terms.select("qid", F.col("term").alias("a"), F.lead("term").over(w).alias("b"))
    single = two.select("qid", F.lit("term").alias("kind"), "a", F.lit(None).cast("string").alias("b"))
    pairs = two.where("b is not null").select("qid", F.explode(F.array(F.lit("ordered"), F.lit("unordered"))).alias("kind"), "a", "b")
    return single.unionByName(pairs)


def prune_cliques(c: DataFrame, terms: DataFrame, n_docs: DataFrame, threshold: float | DataFrame = 0.12, scope: str = "all", keep_one: bool = False) -> DataFrame:
    """Cliques without a term of idf ln(N / df) under threshold; scope 'pairs' spares the single terms.

    threshold is one number, or a frame (qid, threshold) with a number for each query.
    keep_one spares the single term of the highest idf (ties by term) of a query that
    would lose all its cliques.
    """
    mine = c.select("qid", F.col("a").alias("_low")).unionByName(c.where("b is not null").select("qid", F.col("b").alias("_low"))).distinct()
    idf_of = mine.join(terms.select(F.col("term").alias("_low"), "df"), "_low").crossJoin(F.broadcast(n_docs.select("n"))).withColumn("_idf", F.log(F.col("n") / F.col("df")))
    bound = F.lit(float(threshold)) if not isinstance(threshold, DataFrame) else F.col("threshold")
    low = (idf_of.join(threshold, "qid") if isinstance(threshold, DataFrame) else idf_of).where(F.col("_idf") < bound).select("qid", "_low")
    # two joins on equality, not one on either term
    hit = c.join(low.withColumnRenamed("_low", "a"), ["qid", "a"], "left_anti").join(low.withColumnRenamed("_low", "b"), ["qid", "b"], "left_anti").select(*c.columns)
    out = c.where("kind = 'term'").unionByName(hit.where("kind <> 'term'")) if scope == "pairs" else hit
    if not keep_one:
        return out
    empty = c.join(out.select("qid").distinct(), "qid", "left_anti").where("kind = 'term'")
    w = Window.partitionBy("qid").orderBy(F.desc("_idf"), "a")
    best = empty.join(idf_of.withColumnRenamed("_low", "a").select("qid", "a", "_idf"), ["qid", "a"]).withColumn("_r", F.row_number().over(w)).where("_r = 1")
    return out.unionByName(best.select(*c.columns))


def ordered_count(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(F.transform(a, lambda p: p + 1), b))


def near_count(a: Column, b: Column, width: int = 8) -> Column:
    """Positions of a with another position of b nearer than width: a set of b's surroundings is met once, not each position by each."""
    around = F.flatten(F.transform(b, lambda r: F.filter(F.sequence(r - (width - 1), r + (width - 1)), lambda p: p != r)))
    return F.size(F.array_intersect(a, around))


def clique_hits(c: DataFrame, positional: DataFrame, width: int = 8) -> DataFrame:
    """(kind, a, b, docno, n) with n > 0, and dl where positional has it: a clique that several queries have is matched once."""
    some = c.select("kind", "a", "b").distinct()
    dl = [x for x in ("dl",) if x in positional.columns]
    one = positional.join(bounded(some.where("kind = 'term'").withColumnRenamed("a", "term"), c), "term").select("kind", F.col("term").alias("a"), "b", "docno", F.col("tf").alias("n"), *dl)
    pairs = bounded(some.where("kind <> 'term'"), c)
    left = positional.select(F.col("term").alias("a"), "docno", F.col("positions").alias("pa"), *dl).join(pairs, "a")
    second = positional.select(F.col("term").alias("b"), "docno", F.col("positions").alias("pb")).join(bounded(pairs.select("b").distinct(), c), "b", "left_semi")
    both = left.join(second, ["b", "docno"])
    n = F.when(F.col("kind") == "ordered", ordered_count(F.col("pa"), F.col("pb"))).otherwise(near_count(F.col("pa"), F.col("pb"), width))
    return one.unionByName(both.select("kind", "a", "b", "docno", n.cast("long").alias("n"), *dl)).where("n > 0")


def _same_clique(of: DataFrame) -> tuple[DataFrame, Column]:
    """of with kind, a and b named apart, and the condition that joins it to clique_hits."""
    key = (F.col("kind") == F.col("_kind")) & (F.col("a") == F.col("_a")) & F.col("b").eqNullSafe(F.col("_b"))
    return of.withColumnsRenamed({x: f"_{x}" for x in ("kind", "a", "b")}), key


def clique_matches(c: DataFrame, positional: DataFrame, width: int = 8) -> DataFrame:
    """(qid, kind, a, b, docno, n) with n > 0."""
    of, key = _same_clique(c.select("qid", "kind", "a", "b"))
    return clique_hits(c, positional, width).join(bounded(of, c), key).select("qid", "kind", "a", "b", "docno", "n")


def clique_counts(matches: DataFrame) -> DataFrame:
    return matches.groupBy("qid", "kind", "a", "b").agg(F.sum("n").alias("cf"))


def mrf(c: DataFrame, positional: DataFrame, lengths: DataFrame, stats: DataFrame, mu: float = 1000, width: int = 8, weights: dict[str, float] = WEIGHTS) -> DataFrame:
    """(qid, docno, score): weighted Dirichlet parts of all cliques that the collection has, for documents with any of them."""
    hits = cut(clique_hits(c, positional, width), "cliques")  # a clique's counts and its parts both read it
    cf = hits.groupBy("kind", "a", "b").agg(F.sum("n").alias("cf"))  # a row a clique
    asked, key = _same_clique(c.groupBy("qid", "kind", "a", "b").agg(F.count("*").alias("m")))  # m: a query may have a clique more than once
    weight = F.when(F.col("kind") == "term", d(weights["term"])).when(F.col("kind") == "ordered", d(weights["ordered"])).otherwise(d(weights["unordered"]))
    counts = cf.join(bounded(asked, c), key).crossJoin(F.broadcast(stats.select("c"))).select("qid", "kind", "a", "b", "m", (F.col("cf") * F.col("m")).alias("cf"), "c", weight.alias("w"))
    known, key = _same_clique(counts)
    got = with_lengths(hits.join(bounded(known, c), key), lengths)
    part = F.col("m") * F.col("w") * F.log(d(1) + F.col("n") * F.col("c") / (d(mu) * F.col("cf")))
    some = got.groupBy("qid", "docno").agg(F.sum(part).alias("_p"), F.max("dl").alias("dl"))
    whole = counts.groupBy("qid").agg(F.sum("w").alias("_w"), F.sum(F.col("w") * F.log(F.col("cf") / F.col("c"))).alias("_k"))
    out = some.join(bounded(whole, c), "qid")
    return out.select("qid", "docno", F.round(F.col("_p") + F.col("_w") * F.log(d(mu) / (F.col("dl") + d(mu))) + F.col("_k"), ROUND).alias("score"))


def mrf_bm25(
    c: DataFrame, positional: DataFrame, lengths: DataFrame, stats: DataFrame, k1: float = 0.5, b: float = 0.3, kind: str = "plus1", width: int = 8,
    weights: dict[str, float] = WEIGHTS,
) -> DataFrame:
    """(qid, docno, score): the phrase model on a bm25 base: a clique counts as a term with its own tf and df."""
    m = clique_matches(c, positional, width)
    weight = F.when(F.col("kind") == "term", d(weights["term"])).when(F.col("kind") == "ordered", d(weights["ordered"])).otherwise(d(weights["unordered"]))
    known = m.groupBy("qid", "kind", "a", "b").agg(F.count("*").alias("df")).withColumn("w", weight).crossJoin(F.broadcast(stats.select(F.col("n").alias("_n"), "avgdl")))
    known = known.withColumnsRenamed({x: f"_{x}" for x in ("qid", "kind", "a", "b")})
    key = (F.col("qid") == F.col("_qid")) & (F.col("kind") == F.col("_kind")) & (F.col("a") == F.col("_a")) & F.col("b").eqNullSafe(F.col("_b"))
    got = m.join(bounded(known, c), key).join(lengths.select("docno", "dl"), "docno")
    part = F.col("w") * bm25_part(F.col("n"), F.col("dl"), F.col("_n"), F.col("avgdl"), F.col("df"), F.lit(1), k1, b, kind)
    return got.groupBy("qid", "docno").agg(F.round(F.sum(part), ROUND).alias("score"))
