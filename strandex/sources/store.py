"""Index tables on a shared file system: writing, versions, the postings directory, exports, run files."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import analysis as an
from ..operators import index as ix
from ..session import scratch_path, scratch_paths

POSTINGS = T.StructType([
    T.StructField("term", T.StringType()), T.StructField("docno", T.LongType()), T.StructField("tf", T.LongType()),
    T.StructField("positions", T.ArrayType(T.IntegerType())), T.StructField("dl", T.LongType()),
])
MANIFEST = "version string, n long, c long, avgdl double, variant string, tokenizer string"


def check_schema(df: DataFrame, want: T.StructType) -> DataFrame:
    """df, or an error that names the fields that differ."""
    have = {f.name: f.dataType.simpleString() for f in df.schema}
    odd = {f.name: (f.dataType.simpleString(), have.get(f.name)) for f in want if have.get(f.name) != f.dataType.simpleString()}
    if odd:
        raise ValueError(f"fields differ (wanted, found): {odd}")
    return df


def write_index(postings: DataFrame, path: str, *by: str) -> None:
    """Rows sorted by term and docno in each file, with a Bloom filter on term so that a fetch skips row groups."""
    w = postings.write.option("parquet.bloom.filter.enabled#term", "true").option("parquet.block.size", 16 << 20)
    (w.partitionBy(*by) if by else w).parquet(path)


def build_store(docs: DataFrame, path: str, variant: str = "sorted-positional") -> None:
    """A version of an index: postings, lengths, terms, statistics, and last of all the manifest that makes it valid."""
    spark = docs.sparkSession
    write_index(ix.build_positional(docs), f"{path}/postings")
    # all else comes from the index itself: texts are analysed once
    post = spark.read.schema(POSTINGS).parquet(f"{path}/postings")
    have = post.groupBy("docno").agg(F.sum("tf").alias("dl"))
    docs.select("docno").join(have, "docno", "left").select("docno", F.coalesce("dl", F.lit(0)).alias("dl")).write.parquet(f"{path}/lengths")
    an.term_statistics(post).write.parquet(f"{path}/terms")
    lengths = spark.read.parquet(f"{path}/lengths")
    s = lengths.agg(F.count("*").alias("n"), F.coalesce(F.sum("dl"), F.lit(0)).alias("c")).withColumn("avgdl", F.try_divide(F.col("c"), F.col("n")))
    s.select(F.lit(uuid.uuid4().hex).alias("version"), "n", "c", "avgdl", F.lit(variant).alias("variant"), F.lit(an.WORDS).alias("tokenizer")).coalesce(1).write.json(f"{path}/manifest")


class Index:
    """A committed version, read through its manifest."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        self.stats = spark.read.schema(MANIFEST).json(f"{path}/manifest")
        self.postings = spark.read.schema(POSTINGS).parquet(f"{path}/postings")
        self.lengths = spark.read.schema("docno long, dl long").parquet(f"{path}/lengths")
        self.terms = spark.read.schema("term string, df long, cf long").parquet(f"{path}/terms")


_BUILT: dict[tuple[str, str], str] = {}


def index_of(spark: SparkSession, sf_dir: str) -> Index:
    """The index of a table set's documents, built on first use in an application and then read from its files."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if _BUILT.get(key) not in scratch_paths(spark):
        path = scratch_path(spark, "index")
        build_store(an.collection(spark, sf_dir), path)
        _BUILT[key] = path
    return Index(spark, _BUILT[key])


def is_built(spark: SparkSession, sf_dir: str) -> bool:
    """Whether this application has written the index that index_of gives."""
    return _BUILT.get((spark.sparkContext.applicationId, sf_dir)) in scratch_paths(spark)


class Segments:
    """One index for each document partition, built from its own documents: postings, lengths, terms and statistics that know of no other."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        by = T.StructField("seg", T.IntegerType())
        self.postings = spark.read.schema(T.StructType([*POSTINGS, by])).parquet(f"{path}/postings")
        self.lengths = spark.read.schema("docno long, dl long, seg int").parquet(f"{path}/lengths")
        self.terms = spark.read.schema("term string, df long, cf long, seg int").parquet(f"{path}/terms")
        self.stats = spark.read.schema(MANIFEST + ", seg int").json(f"{path}/manifest").select("seg", "n", "c", "avgdl")

    def alone(self, seg: int) -> Index:
        """One segment's index, read from its own folders only."""
        one = Index.__new__(Index)
        one.spark, one.path = self.spark, self.path
        read, at = self.spark.read, f"seg={seg}"
        one.postings = read.schema(POSTINGS).parquet(f"{self.path}/postings/{at}")
        one.lengths = read.schema("docno long, dl long").parquet(f"{self.path}/lengths/{at}")
        one.terms = read.schema("term string, df long, cf long").parquet(f"{self.path}/terms/{at}")
        one.stats = read.schema(MANIFEST).json(f"{self.path}/manifest/{at}")
        return one


def build_segments(docs: DataFrame, path: str, seg: Column, variant: str = "sorted-positional") -> None:
    """An index for each value of seg, all by one job: the shuffle's key is (segment, term), and files lie apart by segment.

    The manifests, which make the segments valid, come last.
    """
    spark = docs.sparkSession
    with_seg = docs.withColumn("seg", seg)
    of = with_seg.select("docno", "seg")
    post = an.analyze_arrow(with_seg, positional=True, markers=False, keep=("seg",)).where("kind = 'p'").select("seg", "term", "docno", "tf", "positions", "dl")
    write_index(ix.by_term_docno(post, "seg"), f"{path}/postings", "seg")
    held = spark.read.schema(T.StructType([*POSTINGS, T.StructField("seg", T.IntegerType())])).parquet(f"{path}/postings")
    have = held.groupBy("docno").agg(F.max("dl").alias("dl"))
    of.join(have, "docno", "left").select("seg", "docno", F.coalesce("dl", F.lit(0)).alias("dl")).write.partitionBy("seg").parquet(f"{path}/lengths")
    an.term_statistics(held, "seg").write.partitionBy("seg").parquet(f"{path}/terms")
    lengths = spark.read.schema("docno long, dl long, seg int").parquet(f"{path}/lengths")
    s = lengths.groupBy("seg").agg(F.count("*").alias("n"), F.sum("dl").alias("c")).withColumn("avgdl", F.col("c") / F.col("n"))  # a row a segment
    out = s.select("seg", F.lit(uuid.uuid4().hex).alias("version"), "n", "c", "avgdl", F.lit(variant).alias("variant"), F.lit(an.WORDS).alias("tokenizer"))
    out.coalesce(1).write.partitionBy("seg").json(f"{path}/manifest")


def are_built(spark: SparkSession, sf_dir: str, n: int = 10) -> bool:
    return is_built(spark, f"{sf_dir}#segments{n}")


def segments_of(spark: SparkSession, sf_dir: str, n: int = 10) -> Segments:
    """The ten segments of a table set's documents, built on first use in an application."""
    key = (spark.sparkContext.applicationId, f"{sf_dir}#segments{n}")
    if _BUILT.get(key) not in scratch_paths(spark):
        path = scratch_path(spark, "segments")
        build_segments(an.collection(spark, sf_dir), path, F.pmod(F.col("docno") - 1, F.lit(n)).cast("int"))
        _BUILT[key] = path
    return Segments(spark, _BUILT[key])


PROPAGATED = T.StructType([*POSTINGS, *(T.StructField(c, T.LongType()) for c in ("gdf", "gcf")), T.StructField("seg", T.IntegerType())])


def write_back(segments: Segments, propagated: DataFrame, stats: DataFrame, path: str) -> DataFrame:
    """A new version of the segments' indexes that carries global figures; its manifest, written last, says N, C and the mean length.

    Returns the postings of the new version with gn and gc.
    """
    spark = segments.spark
    write_index(propagated.repartition("seg", "term").sortWithinPartitions("seg", "term", "docno"), f"{path}/postings", "seg")
    stats.select(F.lit(uuid.uuid4().hex).alias("version"), "n", "c", "avgdl", F.lit("global-statistics").alias("variant"), F.lit(an.WORDS).alias("tokenizer")).coalesce(1).write.json(f"{path}/manifest")
    said = spark.read.schema(MANIFEST).json(f"{path}/manifest").select(F.col("n").alias("gn"), F.col("c").alias("gc"))
    return spark.read.schema(PROPAGATED).parquet(f"{path}/postings").crossJoin(F.broadcast(said))


def build_directory(spark: SparkSession, path: str) -> DataFrame:
    """(term, file_path, first_row, rows): where each list lies, by a pass over the written files: the number of its first row in its file."""
    rows = spark.read.parquet(f"{path}/postings").select("term", "_metadata.file_path", F.col("_metadata.row_index").alias("_at"))
    return rows.groupBy("term", "file_path").agg(F.min("_at").alias("first_row"), F.count("*").alias("rows"))


def read_by_directory(spark: SparkSession, directory: DataFrame, terms: DataFrame) -> DataFrame:
    """Only rows that the directory names: files without the terms aren't opened, and of the others rows by number.

    As many paths come back as files hold a query's terms.
    """
    from ..operators.search import bounded

    wanted = directory.join(bounded(terms.select("term").distinct()), "term")
    paths = [r[0] for r in wanted.select("file_path").distinct().collect()]
    if not paths:
        return spark.createDataFrame([], POSTINGS)
    rows = spark.read.schema(POSTINGS).parquet(*paths).select("*", F.col("_metadata.file_path").alias("_path"), F.col("_metadata.row_index").alias("_at"))
    # files are sorted by term: a list is one range of rows, and a term stands in one file but for splits
    spans = wanted.select(F.col("term").alias("_term"), F.col("file_path").alias("_file"), "first_row", "rows")
    got = rows.join(bounded(spans, terms), (F.col("_path") == F.col("_file")) & (F.col("term") == F.col("_term")))
    return got.where("_at >= first_row and _at < first_row + rows").select(*[f.name for f in POSTINGS])


def export_index(index: Index, path: str) -> Index:
    """The two-cluster baseline: a copy with the same version, checked against its manifest and by what it holds."""
    index.postings.sortWithinPartitions("term", "docno").write.parquet(f"{path}/postings")
    index.lengths.write.parquet(f"{path}/lengths")
    index.terms.write.parquet(f"{path}/terms")
    index.stats.coalesce(1).write.json(f"{path}/manifest")
    out = Index(index.spark, path)
    a, b = (json.loads(x.stats.toJSON().first()) for x in (index, out))
    if a != b:
        raise RuntimeError(f"the copy has another manifest: {a} {b}")
    held = out.postings.agg(F.count("*").alias("rows"), F.sum("tf").alias("c")).first()
    listed = out.terms.agg(F.sum("df").alias("rows"), F.sum("cf").alias("c")).first()
    if tuple(held) != tuple(listed) or (held["c"] or 0) != (b["c"] or 0):
        raise RuntimeError(f"the copy's rows aren't those of its vocabulary and manifest: {held} {listed} {b}")
    return out


def write_run(run: DataFrame, path: str, tag: str) -> None:
    """Six blank-separated columns: query, Q0, document, rank, score, tag."""
    run.select(F.concat_ws(" ", "qid", F.lit("Q0"), "doc_id", "rank", F.col("score").cast("string"), F.lit(tag)).alias("value")).write.text(path)


def read_run(spark: SparkSession, path: str) -> DataFrame:
    cols = "qid long, q0 string, doc_id long, rank int, score double, tag string"
    return spark.read.schema(cols).csv(path, sep=" ").drop("q0")


def write_qrels(qrels: DataFrame, path: str) -> None:
    """Four blank-separated columns: query, 0, document, judgement."""
    qrels.select(F.concat_ws(" ", "qid", F.lit("0"), "doc_id", "rel").alias("value")).write.text(path)


def read_qrels(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("qid long, iter string, doc_id long, rel int").csv(path, sep=" ").drop("iter")


def write_bucketed(postings: DataFrame, name: str, n: int = 16) -> None:
    """A table whose joins on term need no shuffle."""
    postings.write.mode("overwrite").bucketBy(n, "term").sortBy("term", "docno").saveAsTable(name)
