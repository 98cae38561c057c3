"""Shared pieces of the corpus operators."""

from __future__ import annotations

import sys
import types

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import cut, discard

#: White space of the word contracts: blank, tab, line feed, vertical tab, form feed, return.
WORD = r"[^\x20\x09-\x0D]+"


def worker_cache() -> dict:
    """A dict that lives as long as the Python worker, whichever way this package reached it."""
    return sys.modules.setdefault("_strandex_worker", types.ModuleType("_strandex_worker")).__dict__


def trimmed(batches):
    """batches, and at their end what the allocator holds unused goes back to the system: idle workers stay small."""
    try:
        yield from batches
    finally:
        import ctypes
        import gc

        import pyarrow

        gc.collect()
        pyarrow.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):
            pass  # another C library: nothing to trim


def text_of(df: DataFrame, name: str = "text") -> Column:
    """The text column as a string, null as empty."""
    return F.coalesce(df[name].cast("string"), F.lit(""))


def quoted(columns: list[str]) -> list[str]:
    """Column names as select() takes them, whatever characters they hold."""
    return [f"`{c}`" for c in columns]


def spared(columns: list[str], used: tuple[str, ...]) -> dict[str, str]:
    """Names by which a caller's columns go inside an operator, so that none can clash with its own: those in `used` keep theirs."""
    return {c: c if c in used else f"__{i}" for i, c in enumerate(columns)}


def components(edges: DataFrame) -> DataFrame:
    """Connected components of edges(a, b): rows (node, root), root the smallest node.

    Alternating large-star and small-star passes: each pass is one shuffle by node,
    hubs are pre-aggregated to their minimum before the shuffle, and the number of
    passes grows with the logarithm of the longest chain. Each pass is written to the
    shared folder. Nodes without an edge do not appear. Null ends are ignored.
    """
    both = edges.where("a is not null and b is not null and a <> b").select(
        F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")
    )
    cur, last = cut(both.distinct(), "cc"), None
    while True:  # roots only ever fall, so it ends
        # every node adopts the smallest node among itself and its neighbours
        sym = cur.select(F.col("hi").alias("n"), F.col("lo").alias("m")).unionByName(
            cur.select(F.col("lo").alias("n"), F.col("hi").alias("m"))
        )
        least = sym.groupBy("n").agg(F.least(F.col("n"), F.min("m")).alias("r"))
        hop = cur.join(least.withColumnRenamed("n", "hi").withColumnRenamed("r", "rh"), "hi").join(
            least.withColumnRenamed("n", "lo").withColumnRenamed("r", "rl"), "lo"
        )
        star = hop.select(
            F.explode(
                F.array(
                    F.struct(F.col("hi").alias("x"), F.least("rh", "rl").alias("y")),
                    F.struct(F.col("lo").alias("x"), F.least("rh", "rl").alias("y")),
                    F.struct(F.col("rh").alias("x"), F.least("rh", "rl").alias("y")),
                    F.struct(F.col("rl").alias("x"), F.least("rh", "rl").alias("y")),
                )
            ).alias("e")
        ).select(F.greatest("e.x", "e.y").alias("hi"), F.least("e.x", "e.y").alias("lo"))
        cur, was = cut(star.where("hi <> lo").distinct(), "cc"), cur
        discard(was)
        state = cur.agg(
            F.count("*").alias("n"), F.countDistinct("hi").alias("d"),
            F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)")).alias("s"),
        ).first()
        now = (state["n"], state["s"])
        if state["n"] == state["d"] and now == last:  # one parent each, and nothing moved
            break
        last = now
    return cur.select(F.col("hi").alias("node"), F.col("lo").alias("root"))
