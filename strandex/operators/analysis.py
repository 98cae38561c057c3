"""Documents to numbered, tokenised, counted terms."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.porter import stem
from ..session import cut, table

WORDS = r"([\p{L}\p{N}]+)"


def collection(spark, sf_dir: str) -> DataFrame:
    """documents with docno = doc_id + 1, as their ids are dense from 0."""
    d = table(spark, sf_dir, "documents")
    return d.select((F.col("doc_id") + 1).alias("docno"), "doc_id", "lang", "source", "text")


def number_documents(df: DataFrame, key: str) -> DataFrame:
    """df with docno, dense from 1 in the order of key (any key, dense or not).

    Two passes: a range sort that is written, then each partition's offset. No window
    over all rows.
    """
    placed = cut(df.repartitionByRange(F.col(key)).sortWithinPartitions(key).withColumn("_at", F.monotonically_increasing_id()), "numbered")
    part = F.shiftright("_at", 33)
    sizes = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))  # a row for each task
    starts = sizes.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_start"))
    out = placed.withColumn("_part", part).join(F.broadcast(starts), "_part")
    return out.withColumn("docno", F.col("_start") + F.col("_at").bitwiseAND((1 << 33) - 1) + 1).drop("_part", "_at", "_start")


def tokenize(text: Column) -> Column:
    """Lower-cased runs of letters and digits."""
    return F.regexp_extract_all(F.lower(text), F.lit(WORDS), F.lit(1))


def stem_plural(term: Column) -> Column:
    """Plural stripping in two patterns, as SQL can say it."""
    return F.regexp_replace(F.regexp_replace(term, r"ies$", "y"), r"([^s])s$", "$1")


def stem_vocabulary(tokens: DataFrame) -> DataFrame:
    """tokens with stemmed terms: the distinct terms are stemmed once, then joined back."""

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([stem(t) for t in b.column(0).to_pylist()])], names=["term", "_stem"])

    stems = tokens.select("term").distinct().mapInArrow(run, "term string, _stem string")
    return tokens.join(stems, "term").withColumn("term", F.col("_stem")).drop("_stem")


def stop_lists(spark) -> DataFrame:
    """(lang, term) from the lists that Spark ML ships; a few hundred rows."""
    from pyspark.ml.feature import StopWordsRemover

    names = {"en": "english", "fr": "french", "de": "german", "es": "spanish"}
    rows = [(k, w) for k, n in names.items() for w in sorted(set(StopWordsRemover.loadDefaultStopWords(n))) if w]
    return spark.createDataFrame(rows, "lang string, term string")


def tokens(docs: DataFrame, *more: str) -> DataFrame:
    """(docno, pos, term): positions count from 0, before any stop word goes."""
    return docs.select("docno", *more, F.posexplode(tokenize(F.col("text"))).alias("pos", "term"))


def drop_stopwords(toks: DataFrame, lists: DataFrame) -> DataFrame:
    """Tokens (with lang) that aren't on their language's list."""
    return toks.join(F.broadcast(lists), ["lang", "term"], "left_anti")


def term_frequencies(toks: DataFrame) -> DataFrame:
    return toks.groupBy("term", "docno").agg(F.count("*").alias("tf"))


def term_positions(toks: DataFrame) -> DataFrame:
    return toks.groupBy("term", "docno").agg(F.count("*").alias("tf"), F.sort_array(F.collect_list("pos")).alias("positions"))


NO_WORD = r"[^\p{L}\p{N}]+"
SLICE = 256  # texts that are analysed together
ANALYSED = "kind string, term string, docno long, tf long, positions array<int>, dl long"


def analyze_arrow(docs: DataFrame, positional: bool = False, markers: bool = True, flush: int = 500_000, keep: tuple[str, ...] = ()) -> DataFrame:
    """One scan for three kinds of rows: postings 'p', partial dfs 'm' (docno 0) and lengths 'l'.

    A posting also carries its document's length, so that ranking needs no join with
    the table of lengths. Terms are counted within a document, so nothing is shuffled by (term, docno).
    Partial dfs are held for a task and given out at its end, or sooner when there
    are `flush` of them: they add up all the same. Whole-number columns named in `keep`
    go with postings and lengths (a marker has none, so keep goes without markers).
    """
    if keep and markers:
        raise ValueError("markers of several parts would add up")
    schema = pa.schema([("kind", pa.string()), ("term", pa.string()), ("docno", pa.int64()), ("tf", pa.int64()), ("positions", pa.list_(pa.int32())), ("dl", pa.int64()), *((c, pa.int32()) for c in keep)])

    def marks(df):
        rows = pa.RecordBatch.from_arrays(
            [pa.array(["m"] * len(df)), pa.array(list(df)), pa.array([0] * len(df), pa.int64()), pa.array(list(df.values()), pa.int64()), pa.nulls(len(df), pa.list_(pa.int32())), pa.nulls(len(df), pa.int64())],
            schema=schema,
        )
        df.clear()
        return rows

    def rows(kind, term, docno, tf, positions, dl, kept):
        n = len(docno)
        cols = [pa.nulls(n, f.type) if c is None else pa.array(c, f.type) for f, c in zip(schema, (None, term, docno, tf, positions, dl, *kept))]
        return pa.RecordBatch.from_arrays([pa.repeat(pa.scalar(kind), n), *cols[1:]], schema=schema)

    def run(batches):
        df: Counter[str] = Counter()
        for b in (x.slice(i, SLICE) for x in batches for i in range(0, x.num_rows, SLICE)):
            docno, k = np.asarray(b.column(0), np.int64), b.num_rows
            kept = [np.asarray(b.column(c), np.int32) for c in keep]
            split = pc.split_pattern_regex(pc.fill_null(b.column(1), ""), NO_WORD)
            words, doc = split.flatten(), np.repeat(np.arange(k), np.diff(np.asarray(split.offsets)))
            some = pc.not_equal(words, "")  # a text that begins or ends between words
            words, doc = words.filter(some).dictionary_encode(), doc[np.asarray(some)]
            names, m = words.dictionary, max(len(words.dictionary), 1)
            dl = np.bincount(doc, minlength=k).astype(np.int64)
            key = doc * m + np.asarray(words.indices, np.int64)
            order = np.argsort(key, kind="stable")  # a term's positions stay in order
            key = key[order]
            edge = np.flatnonzero(np.diff(key, prepend=-1))
            of, code = np.divmod(key[edge], m)
            ends = np.r_[edge, len(key)]
            at = pa.ListArray.from_arrays(ends.astype(np.int32), (order - (np.cumsum(dl) - dl)[doc[order]]).astype(np.int32)) if positional else None
            yield rows("p", names.take(pa.array(code)), docno[of], np.diff(ends), at, dl[of], [x[of] for x in kept])
            yield rows("l", None, docno, dl, None, dl, kept)
            if markers:
                df.update(dict(zip(names.to_pylist(), np.bincount(code, minlength=len(names)).tolist())))
                if len(df) >= flush:
                    yield marks(df)
        if df:
            yield marks(df)

    return docs.select("docno", F.lower("text").alias("text"), *keep).mapInArrow(run, ANALYSED + "".join(f", {c} int" for c in keep))


def document_lengths(toks: DataFrame) -> DataFrame:
    return toks.groupBy("docno").agg(F.count("*").alias("dl"))


def term_statistics(postings: DataFrame, *by: str) -> DataFrame:
    return postings.groupBy(*by, "term").agg(F.count("*").alias("df"), F.sum("tf").alias("cf"))


def collection_statistics(docs: DataFrame, lengths: DataFrame, *by: str) -> DataFrame:
    """One row (a row for each of `by`): n documents, c tokens, avgdl = c / n."""
    n = docs.groupBy(*by).agg(F.count("*").alias("n"))
    c = lengths.groupBy(*by).agg(F.sum("dl").alias("c"))
    both = n.join(c, list(by)) if by else n.crossJoin(c)  # one row a side
    return both.withColumn("avgdl", F.col("c") / F.col("n"))


def clean_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, host, title, body with scripts, styles, menus and tags gone."""
    h = F.coalesce(F.col("html"), F.lit(""))
    body = F.regexp_replace(F.regexp_replace(h, r"(?is)<(script|style|nav)\b.*?</\1>", " "), r"<[^>]*>", " ")
    for name, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")):
        body = F.replace(body, F.lit(name), F.lit(char))
    return pages.select(
        "page_id", "url", F.expr("try_parse_url(url, 'HOST')").alias("host"), F.regexp_extract(h, r"(?is)<title>(.*?)</title>", 1).alias("title"),
        F.trim(F.regexp_replace(body, r"\s+", " ")).alias("body"),
    )
