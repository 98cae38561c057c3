"""All pairs of near copies: an exact join on the Jaccard of word shingles at one half."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut, discard
from .search import bounded

WIDTH = 5
HEAVY = 1 << 19  # shingles that the order may put last; any such set gives the same pairs
UNIT = 500  # sets that are compared in one place
_HELD = 2_500_000  # shingles that a task counts at once
_U = np.uint64


def _mixed(x: np.ndarray) -> np.ndarray:
    """A well-spread 64-bit value of each."""
    x = (x ^ (x >> _U(32))) * _U(0xD6E8FEB86659FD93)
    x = (x ^ (x >> _U(32))) * _U(0xD6E8FEB86659FD93)
    return x ^ (x >> _U(32))


def words(docs: DataFrame, *more: str) -> DataFrame:
    """(more..., h): a hash of each word of a text in turn."""
    return docs.select(*more, F.transform(F.split("text", r"\s+"), lambda w: F.xxhash64(w)).alias("h"))


def _sets(column: pa.Array) -> list[np.ndarray]:
    """Of each text its sorted distinct shingle hashes; of a text with fewer words none."""
    at, flat = np.asarray(column.offsets), np.asarray(column.values).view(_U)
    roll = np.zeros(max(0, len(flat) - WIDTH + 1), _U)
    for k in range(WIDTH):
        roll = _mixed(roll + flat[k : k + len(roll)])
    roll = roll.view(np.int64)
    out = []
    for lo, hi in zip(at[:-1].tolist(), at[1:].tolist()):
        s = np.sort(roll[lo : max(lo, hi - WIDTH + 1)])
        out.append(s[np.r_[True, s[1:] != s[:-1]]] if len(s) else s)
    return out


def _node(s: np.ndarray) -> int:
    """A hash of a set: texts with equal sets are one node."""
    return int(_mixed(_mixed(s.view(_U) + _U(1)).sum(dtype=_U, keepdims=True) + _U(len(s))).view(np.int64)[0])


def _survey(batches):
    """Rows (False, doc_id, node), and (True, shingle, n) of shingles that some distinct sets of a task hold (lossy counting)."""

    def counted(seen):
        v, n = np.unique(np.concatenate(list(seen.values())), return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(np.ones(int((n >= 3).sum()), bool)), pa.array(v[n >= 3]), pa.array(n[n >= 3].astype(np.int64))], names=["heavy", "a", "b"])

    seen: dict[int, np.ndarray] = {}
    held = 0
    for b in batches:
        found = [(i, _node(s), s) for i, s in zip(b.column("doc_id").to_pylist(), _sets(b.column("h"))) if len(s)]
        yield pa.RecordBatch.from_arrays([pa.array([False] * len(found)), pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.int64())], names=["heavy", "a", "b"])
        for _, node, s in found:
            if node not in seen:
                seen[node] = s
                held += len(s)
            if held > _HELD:
                yield counted(seen)
                seen, held = {}, 0
    if held:
        yield counted(seen)


def _prefixes(heavy: np.ndarray):
    """(s, node, n, first): the shingles of a set that a pair's larger member must share, first those that the smaller must.

    A pair of one half shares two thirds of the smaller set at least, and half of the
    larger: so one of the first n - needed + 1 of each in any common order.
    """

    def run(batches):
        for b in batches:
            s, node, n, first = [], [], [], []
            for x in _sets(b.column("h")):
                size = len(x)
                if not size:
                    continue
                k = _node(x)
                if len(heavy):
                    late = heavy[np.minimum(np.searchsorted(heavy, x), len(heavy) - 1)] == x
                    x = np.concatenate([x[~late], x[late]])
                upto = size - -(-size // 2) + 1
                s.append(x[:upto])
                node.append(np.full(upto, k, np.int64))
                n.append(np.full(upto, size, np.int32))
                first.append(np.arange(upto) < size - -(-2 * size // 3) + 1)
            if s:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in (s, node, n, first)], names=["s", "node", "n", "first"])

    return run


def _verify(batches):
    """(na, nb) of the pairs that link. Of each unit its sets come first (nb null), then its pairs."""
    unit, sets = None, {}
    for b in batches:
        out = []
        of = b.column("h")
        whole = _sets(of.fill_null(pa.scalar([], of.type)))
        for i, (u, na, nb) in enumerate(zip(*(b.column(c).to_pylist() for c in ("unit", "na", "nb")))):
            if u != unit:
                unit, sets = u, {}
            if nb is None:
                sets[na] = whole[i]
                continue
            x, y = sets[na], sets[nb]
            z = np.sort(np.concatenate([x, y]))
            if 3 * int((z[1:] == z[:-1]).sum()) >= len(z):
                out.append((na, nb))
        yield pa.RecordBatch.from_arrays([pa.array([p[i] for p in out], pa.int64()) for i in (0, 1)], names=["na", "nb"])


def _units(near: DataFrame) -> DataFrame:
    """(unit, na, nb): pairs dealt so that those of a family meet; a family of many nodes is dealt by two parts of it."""
    ends = near.select(F.col("na").alias("x"), F.col("nb").alias("y")).unionByName(near.select(F.col("nb").alias("x"), F.col("na").alias("y")))
    least = ends.groupBy("x").agg(F.least("x", F.min("y")).alias("l"))
    family = cut(ends.join(least.withColumnRenamed("x", "y"), "y").groupBy("x").agg(F.min("l").alias("l")), "families")
    parts = family.groupBy("l").agg(F.ceil(F.count("*") / UNIT).alias("p"))
    of = family.join(parts, "l").select("x", "l", F.pmod(F.xxhash64("x"), F.col("p")).alias("p"))
    a, b = (of.select(F.col("x").alias(f"n{c}"), F.col("l").alias(f"l{c}"), F.col("p").alias(f"p{c}")) for c in "ab")
    other = F.when(F.col("la") == F.col("lb"), F.col("pb")).otherwise(F.col("pa"))
    return near.join(a, "na").join(b, "nb").select(F.xxhash64("la", F.least("pa", other), F.greatest("pa", other)).alias("unit"), "na", "nb")


def near_pairs(docs: DataFrame) -> DataFrame:
    """(a, b), a < b: doc_ids of all pairs of texts whose sets of 5-word shingles have a Jaccard of one half or more.

    Texts with equal sets are one node. Nodes that share a shingle of their prefixes are
    compared on their whole sets; shingles that many sets hold come last in the order,
    which only costs time. Texts move once for the pairs of a family. Nothing is capped: pairs
    grow with the square of a group of copies, as they are the result. Shingles and sets
    are compared as 64-bit hashes.
    """
    seen = cut(words(docs, "doc_id").where("h is not null").mapInArrow(_survey, "heavy boolean, a long, b long"), "survey")
    top = seen.where("heavy").groupBy("a").agg(F.sum("b").alias("n")).where("n >= 6").orderBy(F.desc("n"), "a").limit(HEAVY).select("a")
    heavy = np.sort(np.asarray(top.toArrow().column("a")).astype(np.int64))
    members = seen.where("not heavy").select(F.col("a").alias("doc_id"), F.col("b").alias("node"))

    rows = words(docs).where("h is not null").mapInArrow(_prefixes(heavy), "s long, node long, n int, first boolean")
    rows = rows.repartition("s").dropDuplicates(["s", "node"])
    shared = cut(rows.withColumn("_n", F.count("*").over(Window.partitionBy("s"))).where("_n > 1").drop("_n"), "shared")
    less, more = shared.where("first").withColumnsRenamed({"node": "na", "n": "ka"}).drop("first"), shared.withColumnsRenamed({"node": "nb", "n": "kb"}).drop("first")
    near = cut(less.join(more, "s").where("ka <= kb and kb <= 2 * ka and (ka < kb or na < nb)").select("na", "nb").distinct(), "near")
    discard(shared)

    pairs = cut(_units(near), "pairs")
    one = members.groupBy("node").agg(F.min("doc_id").alias("doc_id"))
    asked = cut(pairs.select("unit", F.explode(F.array("na", "nb")).alias("node")).distinct().join(one, "node"), "asked")
    texts = docs.select("doc_id", "text").join(bounded(asked), "doc_id").select("unit", F.col("node").alias("na"), F.lit(None).cast("long").alias("nb"), "text")
    dealt = texts.unionByName(pairs.withColumn("text", F.lit(None).cast("string"))).repartition("unit").sortWithinPartitions("unit", F.asc_nulls_first("nb"))
    linked = cut(words(dealt, "unit", "na", "nb").mapInArrow(_verify, "na long, nb long"), "linked")
    discard(near, pairs, asked)

    copies = members.groupBy("node").agg(F.count("*").alias("_n")).where("_n > 1").select(F.col("node").alias("na"), F.col("node").alias("nb"))
    a, b = members.withColumnsRenamed({"doc_id": "a", "node": "na"}), members.withColumnsRenamed({"doc_id": "b", "node": "nb"})
    found = linked.unionByName(copies).join(a, "na").join(b, "nb").where("na <> nb or a < b")
    return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
