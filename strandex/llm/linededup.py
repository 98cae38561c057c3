"""Repeated runs of lines by a suffix array over line ids. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut, discard
from .common import WORD, quoted, spared, text_of


def order_ranks(keys: DataFrame, used: list[DataFrame], *cols: str) -> DataFrame:
    """Distinct keys with `rank`, their dense place in the order of cols.

    Keys are distinct before they move, range-partitioned and sorted; a key's place is
    its partition's offset plus its place in the partition. The sorted table is
    written, so that a lost executor can't renumber it, and added to `used`.
    """
    spread = keys.select(*cols).distinct()
    placed = cut(
        spread.repartitionByRange(*[F.col(c) for c in cols]).sortWithinPartitions(*cols).withColumn("_at", F.monotonically_increasing_id()),
        "ranks",
    )
    used.append(placed)
    part, inside = F.shiftright("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)
    # one row for each partition of the sort: as many as there are tasks, whatever the data
    starts = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    starts = starts.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_start"))
    return placed.withColumn("_part", part).join(F.broadcast(starts), "_part").select(*cols, (F.col("_start") + inside).alias("rank"))


def _line_table(rows: DataFrame) -> DataFrame:
    """One row for each line that has a word: _key, doc_id, idx (among those lines), h1, h2, words."""
    # two seeds: 128 bits in all, so that unlike lines don't meet at any size
    each = F.transform(
        F.split("text", "\n"),
        lambda x: F.struct(
            F.xxhash64(x).alias("h1"), F.xxhash64(F.lit(1), x).alias("h2"),
            F.size(F.regexp_extract_all(x, F.lit(WORD), F.lit(0))).alias("words"),
        ),
    )
    return rows.select("_key", "doc_id", F.posexplode(F.filter(each, lambda x: x["words"] > 0)).alias("idx", "l")).select(
        "_key", "doc_id", "idx", "l.h1", "l.h2", "l.words"
    )


def _row_key(doc_id: Column, text: Column) -> Column:
    """128 bits of a row's id and text."""
    return F.struct(F.xxhash64(doc_id.isNull(), doc_id, text).alias("a"), F.xxhash64(F.lit(1), doc_id.isNull(), doc_id, text).alias("b"))


def repeated_runs(docs: DataFrame, min_words: int = 50) -> DataFrame:
    """The maximal runs of whole lines, at least min_words words long, that an earlier place holds too.

    Returns _key, doc_id, idx, n_lines, first_doc, first_idx: a run of n_lines lines from
    idx on and the first place of its text (by doc_id, then line). n_lines is the longest
    common prefix of the two suffixes that begin there: the run can be made longer on
    neither side. A copy whose parts stand first in different places gives a run for each.

    How: lines that occur once can't be in a repeated run; what is left falls into
    stretches. Suffixes of the stretches are ranked by prefix doubling: the rank over
    2^k lines is the order of (rank over 2^(k-1) lines here, the same 2^(k-1) lines
    on). Every line of a repeated run is in one that has just min_words words: the least
    from a line on, or the least up to a line. Their numbers of lines n are known
    beforehand (n <= min_words), so there are at most log2(min_words) + 1 rounds
    however long copies are. The suffixes whose longest common prefix has n lines or
    more are an interval of the suffix array: they have equal ranks over the first and
    over the last 2^k of those lines, 2^k <= n < 2^(k+1). An interval's first member
    stays. The common prefix of a later member and of the first reaches as far as
    least runs follow each other in both.

    Hot lines and intervals: counts and minima are taken before rows move, and written, so that
    joins with them are between two shuffles, whose hot partitions Spark splits.
    """
    ids = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    lines = cut(_line_table(ids.select(_row_key(ids["doc_id"], ids["text"]).alias("_key"), "doc_id", "text")), "lines")
    common = cut(lines.groupBy("h1", "h2").agg(F.count("*").alias("_n")).where("_n > 1").select("h1", "h2"), "common")
    kept = lines.join(common, ["h1", "h2"]).dropDuplicates(["_key", "idx"])
    in_doc = Window.partitionBy("_key").orderBy("idx")
    kept = kept.withColumn("run", F.col("idx") - F.row_number().over(in_doc))
    stretch = Window.partitionBy("_key", "run").orderBy("idx")
    kept = kept.withColumn("total", F.sum("words").over(Window.partitionBy("_key", "run"))).where(F.col("total") >= min_words)
    kept = kept.withColumn("upto", F.sum("words").over(stretch)).withColumn("before", F.col("upto") - F.col("words"))
    ahead = Window.partitionBy("_key", "run").orderBy("before").rangeBetween(Window.currentRow, min_words - 1)
    back = Window.partitionBy("_key", "run").orderBy("upto").rangeBetween(1 - min_words, Window.currentRow)
    kept = kept.withColumn("n", F.when(F.col("total") - F.col("before") >= min_words, F.count("*").over(ahead))).withColumn("m", F.when(F.col("upto") >= min_words, F.count("*").over(back)))
    pos = cut(kept.select("_key", "run", "doc_id", "idx", "n", "m", "h1", "h2"), "stretches")
    discard(lines, common)
    depth = pos.agg(F.max(F.greatest("n", "m"))).first()[0] or 1
    levels, used = ["r0"], [pos]
    ranked = pos.join(order_ranks(pos, used, "h1", "h2").withColumnRenamed("rank", "r0"), ["h1", "h2"]).drop("h1", "h2")
    while 2 ** len(levels) <= depth:
        k = len(levels)
        ahead = ranked.withColumn("b", F.lead(levels[-1], 2 ** (k - 1)).over(stretch)).withColumnRenamed(levels[-1], "a")
        ahead = cut(ahead, "double")
        discard(*used)
        used = [ahead]
        names = order_ranks(ahead.where("b is not null"), used, "a", "b").withColumnRenamed("rank", f"r{k}")
        ranked = ahead.join(names, ["a", "b"], "left").withColumnRenamed("a", levels[-1]).drop("b")
        levels.append(f"r{k}")
    ranked = cut(ranked, "suffixes")
    discard(*used)
    # the rank over n lines: two overlapping windows of 2^k lines, 2^k <= n < 2^(k+1)
    whole = ranked.groupBy("_key", "run", "doc_id").agg(F.sort_array(F.collect_list(F.struct("idx", "n", "m", *levels))).alias("s"))
    at = F.sequence(F.lit(0), F.size("s") - 1)
    wide = F.lit(min_words + 1).cast("long")
    # the least runs that begin at a line and those that end at one, each once, as start * wide + lines
    least = F.array_distinct(F.filter(F.concat(
        F.transform(at, lambda i: i * wide + F.col("s")[i]["n"]), F.transform(at, lambda i: (i - F.col("s")[i]["m"] + 1) * wide + F.col("s")[i]["m"])
    ), lambda x: x.isNotNull()))

    def key(x):
        i, n, out = F.floor(x / wide).cast("int"), (x % wide).cast("int"), None
        for k, level in reversed(list(enumerate(levels))):
            pair = F.struct(F.col("s")[i][level].alias("a"), F.col("s")[(i + n - 2**k).cast("int")][level].alias("b"))
            out = F.when(n >= 2**k, pair) if out is None else out.when(n >= 2**k, pair)
        return F.struct(F.col("s")[i]["idx"].alias("idx"), n.alias("n"), out.alias("k"))

    starts = whole.select("_key", "doc_id", F.explode(F.transform(least, key)).alias("x"))
    starts = starts.select(
        "_key", F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "_key", F.col("x.idx").alias("idx")).alias("place"),
        F.col("x.n").alias("n"), F.col("x.k.a").alias("a"), F.col("x.k.b").alias("b"),
    )
    starts = cut(starts, "starts")
    discard(ranked)
    interval = cut(starts.groupBy("n", "a", "b").agg(F.min("place").alias("first"), F.count("*").alias("m")).where("m > 1").drop("m"), "intervals")
    later = starts.join(interval, ["n", "a", "b"]).where("place <> first").select("_key", "place.doc_id", "place.idx", "n", "first")
    # least runs that overlap or touch, as their first copies do, are parts of one common prefix
    later = later.withColumn("_shift", F.col("idx") - F.col("first.idx"))
    beside = Window.partitionBy("_key", "first._key", "_shift").orderBy("idx", "n")
    ends = F.max(F.col("idx") + F.col("n")).over(beside.rowsBetween(Window.unboundedPreceding, -1))
    later = later.withColumn("_new", F.when(F.col("idx") <= ends, 0).otherwise(1)).withColumn("_run", F.sum("_new").over(beside.rowsBetween(Window.unboundedPreceding, 0)))
    return later.groupBy("_key", "doc_id", F.col("first._key").alias("_first"), "_shift", "_run").agg(
        F.min("idx").alias("idx"), (F.max(F.col("idx") + F.col("n")) - F.min("idx")).cast("int").alias("n_lines"), F.min("first").alias("first")
    ).select("_key", "doc_id", "idx", "n_lines", F.col("first.doc_id").alias("first_doc"), F.col("first.idx").alias("first_idx"))


def drop_repeated_lines(docs: DataFrame, min_words: int = 50) -> DataFrame:
    """docs with later copies of repeated line runs deleted from text, plus n_lines and n_removed.

    Lines without a word belong to no run and stay. Nulls: a null text is an empty
    one; a null doc_id sorts last. Rows with equal doc_id and text count as one
    document and get the same result. Other columns pass through; columns named
    n_lines and n_removed are replaced.
    """
    gone = repeated_runs(docs, min_words).select("_key", F.explode(F.sequence("idx", F.col("idx") + F.col("n_lines") - 1)).alias("i"))
    gone = gone.groupBy("_key").agg(F.collect_set("i").alias("_gone"))
    keep = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    text = text_of(docs)
    name = spared(keep, ())
    parts = docs.select(
        *[docs[f"`{c}`"].alias(name[c]) for c in keep if c != "text"], F.split(text, "\n").alias("_lines"),
        F.filter(F.transform(F.split(text, "\n"), lambda x, i: F.when(x.rlike(r"[^\x20\x09-\x0D]"), i)), lambda x: x.isNotNull()).alias("_worded"),
        _row_key(docs["doc_id"].cast("long"), text).alias("_key"),
    ).join(gone, "_key", "left")
    # idx counts lines with words: the line numbers of those, in order, before the join makes them a column
    out = parts.select(
        *[F.col(name[c]).alias(c) for c in keep if c != "text"],
        F.coalesce(F.size("_gone"), F.lit(0)).cast("long").alias("n_removed"),
        F.size("_lines").cast("long").alias("n_lines"),
        F.when(F.size("_gone") > 0, F.array_join(
            F.transform(
                F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), F.transform("_gone", lambda j: F.col("_worded")[j])),
                lambda i: F.col("_lines")[i],
            ), "\n")).otherwise(F.array_join("_lines", "\n")).alias("text"),
    )
    return out.select(*quoted(keep), "n_lines", "n_removed")
