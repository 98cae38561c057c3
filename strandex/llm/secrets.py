"""Secret scans over a content-addressed ledger of text versions. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import text_of

#: Fixed values of the base rules, in the order in which kinds are listed: kind, pattern, group, least length.
RULES = (
    ("assign", r"((?i:password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 12),
    ("access", r"AKIA[A-Z0-9]+", 0, 18),
    ("hex", r"[0-9a-f]{16,}", 0, 16),  # as runs are maximal, the same as runs of any length kept from 16 on
)

VERSION = "base-1"


def _matches(text: Column, kind: int, pattern: str, group: int) -> Column:
    """(kind, gap before it, length, length of its value) of each leftmost non-overlapping match, in code points."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    each = F.zip_with(
        F.slice(F.split(text, pattern, -1), 1, F.size(found)), found,
        lambda g, m: F.struct(
            F.lit(kind).alias("kind"), F.length(g).cast("long").alias("gap"), F.length(m).cast("long").alias("len"),
            F.length(F.regexp_extract(m, pattern, group) if group else m).alias("value"),
        ),
    )
    # gaps are only cut out where there is something to find
    return F.when(text.rlike(pattern), each).otherwise(F.array().cast("array<struct<kind:int,gap:bigint,len:bigint,value:int>>"))


def findings(texts: DataFrame, key: str = "blob") -> DataFrame:
    """(key, spans) of texts(key, text), key unique: all spans of a text by start, then kind in the rules' order.

    Matches become rows, and their starts running sums: work in proportion to a text's
    matches. Rows stay in the partition of their key.
    """
    each = F.concat(*[_matches(F.col("text"), i, p, g) for i, (_, p, g, _) in enumerate(RULES)])
    rows = texts.select(key, F.posexplode_outer(each).alias("_at", "_m")).select(key, "_at", "_m.*")
    end = F.sum(F.col("gap") + F.col("len")).over(Window.partitionBy(key, "kind").orderBy("_at"))
    least = F.get(F.array(*[F.lit(n) for *_, n in RULES]), F.col("kind"))
    span = F.when(F.col("value") >= least, F.struct((F.col("_end") - F.col("len")).alias("start"), F.col("kind"), F.col("_end").alias("end")))
    return rows.withColumn("_end", end).groupBy(key).agg(F.sort_array(F.collect_list(span)).alias("spans"))


def scan_unseen(docs: DataFrame, ledger: DataFrame | None = None, version: str = VERSION) -> DataFrame:
    """Ledger rows (blob, version, spans) for the texts that the ledger hasn't under this version.

    A blob is the SHA-256 of a text: copies and unchanged versions are scanned once,
    however many rows or paths hold them; copies meet before the shuffle.
    """
    texts = docs.select(text_of(docs).alias("text")).select(F.sha2("text", 256).alias("blob"), "text")
    if ledger is not None:
        texts = texts.join(ledger.where(F.col("version") == version).select("blob").distinct(), "blob", "left_anti")
    unseen = texts.groupBy("blob").agg(F.first("text").alias("text"))
    return findings(unseen).select("blob", F.lit(version).alias("version"), "spans")


def extend_ledger(docs: DataFrame, ledger: DataFrame | None = None, version: str = VERSION) -> DataFrame:
    """The ledger with what is new in docs."""
    fresh = scan_unseen(docs, ledger, version)
    return fresh if ledger is None else ledger.select(*fresh.columns).unionByName(fresh)


def locate(docs: DataFrame, ledger: DataFrame, version: str = VERSION) -> DataFrame:
    """Findings back at every row that holds a blob: doc_id, spans.

    A null text is an empty one. Repeated rows each get their findings. Other columns
    are not read. Only blobs with findings travel; all other rows get an empty array.
    Give a ledger that is written: the join is then between two shuffles, and Spark
    splits the partition of a text that very many rows hold.
    """
    hits = ledger.where((F.col("version") == version) & (F.size("spans") > 0)).select(F.col("blob").alias("_blob"), "spans")
    rows = docs.select("doc_id", F.sha2(text_of(docs), 256).alias("_blob"))
    none = F.array().cast("array<struct<start:long,kind:int,end:long>>")
    return rows.join(hits, "_blob", "left").select("doc_id", F.coalesce("spans", none).alias("spans"))


def digest(located: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans as kind:start:end, comma-joined."""
    kinds = F.array(*[F.lit(k) for k, *_ in RULES])
    joined = F.array_join(
        F.transform("spans", lambda x: F.concat_ws(":", F.get(kinds, x["kind"]), x["start"].cast("string"), x["end"].cast("string"))), ","
    )

    def of_kind(i: int) -> Column:
        return F.size(F.filter("spans", lambda x: x["kind"] == i)).cast("long")

    count = [of_kind(i).alias(f"n_{k}") for i, (k, *_) in enumerate(RULES)]
    return located.select("doc_id", *count, joined.alias("_j")).select(
        "doc_id", *[f"n_{k}" for k, *_ in RULES], F.sha2("_j", 256).alias("base_sha256"), F.col("_j").alias("spans")
    )
