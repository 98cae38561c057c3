"""Mixing sources to target weights with exact block quotas and a hypergeometric splitting tree."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut
from .common import WORD, spared, text_of

#: Blocks that one hypergeometric draw can deal.
MAX_BLOCKS = 500_000_000


@dataclass(frozen=True)
class MixPlan:
    """Per source: (source, words, target, whole passes, words of the last pass)."""

    rows: list[tuple]
    total: int


def targets(sizes: list[int], weights: list[float], cap: float = 3.0) -> list[float]:
    """Shares of the total by weight; who reaches cap times its size stops there, the excess is reshared."""
    total, out, active = sum(sizes), [0.0] * len(sizes), set(range(len(sizes)))
    left = float(total)
    while active:
        w = sum(weights[i] for i in active)
        over = [i for i in active if left * weights[i] / w > cap * sizes[i]]
        if not over:
            for i in active:
                out[i] = left * weights[i] / w
            break
        for i in over:
            out[i] = cap * sizes[i]
            active.discard(i)
        left = total - sum(out[i] for i in range(len(sizes)) if i not in active)
    return out


def word_count(text: Column) -> Column:
    return F.size(F.regexp_extract_all(text, F.lit(WORD), F.lit(0))).cast("long")


def plan_mix(sized: DataFrame, cycle: tuple[float, ...] = (5, 2, 1), cap: float = 3.0) -> MixPlan:
    """One aggregation over (source, size); the plan, one row for each source, is held by the driver."""
    by = sized.groupBy("source").agg(F.sum("size").alias("words")).collect()
    by.sort(key=lambda r: (r["source"] is None, r["source"] or ""))  # str order is code point order
    sizes = [int(r["words"] or 0) for r in by]
    goal = targets(sizes, [cycle[i % len(cycle)] for i in range(len(by))], cap)
    rows = []
    for r, size, t in zip(by, sizes, goal, strict=True):
        words = int(t + 0.5)
        passes = words // size if size else 0
        rows.append((r["source"], size, t, passes, words - passes * size))
    return MixPlan(rows, sum(sizes))


def split_quotas(quotas: np.ndarray, shards: int, seed: int) -> np.ndarray:
    """[shards, sources] block counts: each node of the tree deals its blocks to its two halves.

    A deal is a multivariate hypergeometric draw, so every shard gets the mix that a
    full shuffle would give it, with exact totals by source and even totals by shard.
    """
    out = np.zeros((shards, len(quotas)), np.int64)
    stack = [(0, shards, quotas.astype(np.int64))]
    while stack:
        lo, hi, have = stack.pop()
        if hi - lo == 1:
            out[lo] = have
            continue
        mid = (lo + hi) // 2
        take = int(have.sum()) * (mid - lo) // (hi - lo)
        rng = np.random.default_rng([seed, lo, hi])
        left = rng.multivariate_hypergeometric(have, take, method="marginals") if take else np.zeros_like(have)
        stack += [(lo, mid, left), (mid, hi, have - left)]
    return out


def mix(
    docs: DataFrame, cycle: tuple[float, ...] = (5, 2, 1), cap: float = 3.0, shards: int = 16, seed: int = 7, bucket_digits: int = 3,
    size: Column | None = None,
) -> DataFrame:
    """docs with size, source_size, target, taken and copies (copy, words, shard, place).

    A source's documents are permuted by a hash of their ids and cut into
    16**bucket_digits buckets (fewer digits where sources are so many that their blocks
    would pass MAX_BLOCKS). A block is a bucket in one pass over its source. The target
    gives a source's quota of blocks; the splitting tree deals the quotas to shards, and
    each shard draws its blocks from the source's permuted ones, so no block is in two
    shards. A document is taken with each drawn block that holds it: `copies` has one
    entry for each, `taken` is their sum. The last pass ends inside one block, inside one
    document, so that a source's taken words are its target to the word. `place` orders
    a shard's documents.

    Prefix sums are taken by bucket, then in a bucket, so a source with most of the
    rows is spread over all buckets. Reruns agree. Nulls: a null text has size 0; null
    is a source of its own, last in order; null ids share one place in the
    permutation. Repeated rows are rows of their own. Columns of docs with the names
    of the new ones are replaced; empty input gives no rows.
    """
    new = ("size", "source_size", "target", "taken", "copies")
    keep = [c for c in docs.columns if c not in new]
    spark = docs.sparkSession
    name = spared(keep, ("doc_id", "source", "text"))
    sized = docs.select(*[docs[f"`{c}`"].alias(name[c]) for c in keep], (size if size is not None else word_count(text_of(docs))).alias("size"))
    order = F.md5(F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))).cast("binary"))
    sized = sized.withColumn("_order", order).withColumn("_bucket", F.substring("_order", 1, bucket_digits))
    # the one scan that the plan needs; ids, sources and lengths only. Written, as the plan reads it again and again
    buckets = cut(sized.groupBy("source", "_bucket").agg(F.sum("size").alias("_words")), "buckets")
    plan = plan_mix(buckets.select("source", F.col("_words").alias("size")), cycle, cap)
    if not plan.rows:
        plan = MixPlan([(None, 0, 0.0, 0, 0)], 0)
    source_type = dict(docs.dtypes)["source"]
    per_source = spark.createDataFrame(
        [r + (i,) for i, r in enumerate(plan.rows)], f"_source {source_type}, source_size long, target double, _passes long, _rest long, _sid int"
    ).coalesce(1)
    digits = bucket_digits
    while digits and len(plan.rows) * (math.ceil(cap) + 1) * 16**digits > MAX_BLOCKS:
        digits -= 1
    if digits < bucket_digits:
        sized = sized.withColumn("_bucket", F.substring("_bucket", 1, digits))
        buckets = buckets.groupBy("source", F.substring("_bucket", 1, digits).alias("_bucket")).agg(F.sum("_words").alias("_words"))
    # one key for the window over a bucket and for the join with its plan: texts move once for both
    key = F.concat_ws("|", F.when(F.col("source").isNull(), "null").otherwise(F.concat(F.lit("="), F.col("source").cast("string"))), "_bucket").alias("_key")
    sized, buckets = sized.select("*", key), buckets.select("*", key)
    # at most sources * 16**digits rows, whatever the documents
    run = Window.partitionBy("source").orderBy("_bucket")
    placed = buckets.withColumn("_before", F.sum("_words").over(run) - F.col("_words"))
    placed = placed.join(F.broadcast(per_source), F.col("source").eqNullSafe(F.col("_source"))).drop("_source")
    placed = placed.withColumn("_n", F.col("_passes") + (F.col("_rest") > F.col("_before")).cast("long"))
    counts = {r["_sid"]: int(r["n"]) for r in placed.groupBy("_sid").agg(F.sum("_n").alias("n")).collect()}
    quotas = np.array([counts.get(i, 0) for i in range(len(plan.rows))])
    dealt = np.cumsum(split_quotas(quotas, shards, seed), axis=0)
    ends = spark.createDataFrame([(i, [int(x) for x in dealt[:, i]]) for i in range(len(plan.rows))], "_sid int, _ends array<long>").coalesce(1)
    block = placed.where("_n > 0").select("_key", "_bucket", "_sid", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)).alias("_copy"))
    block = block.withColumn("_j", F.row_number().over(Window.partitionBy("_sid").orderBy(F.xxhash64(F.lit(seed), "_bucket", "_copy"), "_bucket", "_copy")) - 1)
    block = block.join(F.broadcast(ends), "_sid").withColumn("_shard", F.size(F.filter("_ends", lambda e: e <= F.col("_j"))))
    shard_of = block.groupBy("_key").agg(
        F.transform(F.sort_array(F.collect_list(F.struct("_copy", "_shard"))), lambda x: x["_shard"]).alias("_shards")
    )
    meta = placed.join(shard_of, "_key", "left").select("_key", "source_size", "target", "_passes", "_rest", "_before", "_shards")
    inside = Window.partitionBy("_key").orderBy("_order", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = sized.withColumn("_in", F.sum("size").over(inside) - F.col("size"))
    rows = rows.join(meta, "_key")
    part = F.greatest(F.lit(0), F.least("size", F.col("_rest") - F.col("_before") - F.col("_in"))).cast("long")
    # one entry for each block that a shard has drawn
    copies = F.filter(
        F.transform(
            F.coalesce("_shards", F.array().cast("array<int>")),
            lambda shard, c: F.struct(
                c.alias("copy"), F.when(c < F.col("_passes"), F.col("size")).otherwise(part).alias("words"), shard.alias("shard"), F.xxhash64(F.lit(seed), "_order", c).alias("place")
            ),
        ),
        lambda x: x["words"] > 0,
    )
    taken = F.aggregate("copies", F.lit(0).cast("long"), lambda a, x: a + x["words"])
    back = [F.col(name[c]).alias(c) for c in keep]
    return rows.withColumn("copies", copies).select(*back, "size", "source_size", "target", taken.alias("taken"), "copies")


def draw(mixed: DataFrame) -> DataFrame:
    """One row for each copy taken: the columns of mix() with copy, words, shard, place; a partial copy's text is cut to its words.

    Rows come shard after shard, each shuffled into the order of `place`. Ranges of
    (shard, place) are dealt to tasks, so that a large shard is more than one task's.
    Columns of docs with the names of the new ones are replaced.
    """
    keep = [c for c in mixed.columns if c not in ("copies", "copy", "words", "shard", "place")]
    name = spared(keep, ("text", "size"))
    out = mixed.select(*[mixed[f"`{c}`"].alias(name[c]) for c in keep], F.explode("copies").alias("_c"))
    n = F.col("_c.words").cast("int")
    # gaps and words in turn: a few documents a source, and no regex that repeats a group over a long text
    first = F.array_join(
        F.zip_with(F.slice(F.split("text", WORD, -1), 1, n), F.slice(F.regexp_extract_all(F.col("text"), F.lit(WORD), F.lit(0)), 1, n), lambda g, w: F.concat(g, w)), ""
    )
    rows = out.withColumn("text", F.when(F.col("_c.words") < F.col("size"), first).otherwise(F.col("text"))).select(
        *[F.col(name[c]).alias(c) for c in keep], "_c.copy", "_c.words", "_c.shard", "_c.place"
    )
    return rows.repartitionByRange("shard", "place").sortWithinPartitions("shard", "place")
