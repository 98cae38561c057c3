"""Plans of builds and searches as values, and the rewrites that Catalyst can't know of."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, fields, replace

from pyspark.sql import DataFrame

from ..operators import index as ix
from ..operators import pagescores, search
from ..session import cut
from ..sources import store

#: A side of a join is broadcast only if it is known to be under this many rows.
BROADCAST_ROWS = 5_000_000
#: A list longer than this would keep one task busy: its key is blocked.
LONG_LIST = 50_000_000


@dataclass(frozen=True)
class Facts:
    """What a rewrite may look at: counted, never guessed."""

    docs: int
    longest_list: int
    query_terms: int
    lengths_rows: int


@dataclass(frozen=True)
class BuildPlan:
    variant: str = "auto"  # sorted, blocked, partial or buffered
    positional: bool = False
    df_source: str = "marker"
    code: str = "golomb"
    block_bits: int = 16


@dataclass(frozen=True)
class SearchPlan:
    model: str = "bm25"  # or ql, mrf
    threshold: float | None = None  # idf under which cliques are pruned
    positional: bool = True
    push_terms: bool = False
    k: int = 1000
    settings: tuple[float, float, float] | None = None
    depth: int = 2000


def choose_variant(p: BuildPlan, f: Facts) -> BuildPlan:
    """Lists that one task couldn't write in good time are spread by block; else the shuffle-sorted build."""
    if p.variant != "auto":
        return p
    return replace(p, variant="blocked" if f.longest_list > LONG_LIST else "sorted")


def choose_df_source(p: BuildPlan, f: Facts) -> BuildPlan:
    """Blocked lists are coded by block, so they need no list's df."""
    return replace(p, df_source="none") if p.variant == "blocked" else p


def drop_positions(p: SearchPlan, f: Facts) -> SearchPlan:
    """Only pairs need positions: the scan then skips the column."""
    return p if p.model == "mrf" else replace(p, positional=False)


def push_query_terms(p: SearchPlan, f: Facts) -> SearchPlan:
    """Few terms become a list in the scan, which skips row groups by it."""
    return replace(p, push_terms=f.query_terms <= 1000)


def drop_threshold(p: SearchPlan, f: Facts) -> SearchPlan:
    return p if p.model == "mrf" else replace(p, threshold=None)


def cap_depth(p: SearchPlan, f: Facts) -> SearchPlan:
    """Without post-processing no more than k hits are asked for."""
    return p if p.settings else replace(p, depth=p.k)


BUILD_RULES: tuple[Callable, ...] = (choose_variant, choose_df_source)
SEARCH_RULES: tuple[Callable, ...] = (drop_positions, drop_threshold, push_query_terms, cap_depth)


def rewrite(plan, facts: Facts, rules: tuple[Callable, ...] | None = None):
    """The plan after all rules, applied until none changes it."""
    rules = rules or (BUILD_RULES if isinstance(plan, BuildPlan) else SEARCH_RULES)
    while True:
        new = plan
        for r in rules:
            new = r(new, facts)
        if new == plan:
            return plan
        plan = new


def explain(plan) -> str:
    return f"{type(plan).__name__}(" + ", ".join(f"{f.name}={getattr(plan, f.name)!r}" for f in fields(plan)) + ")"


def build(plan: BuildPlan, docs: DataFrame) -> DataFrame:
    """The frame of a rewritten plan."""
    if plan.positional:
        return ix.build_positional(docs)
    if plan.variant == "blocked":
        return ix.build_blocked(docs, plan.block_bits, plan.code)
    if plan.variant == "partial":
        return ix.build_partial_lists(docs)
    if plan.variant == "buffered":
        return ix.build_buffered(docs)
    return ix.build_sorted(docs, plan.df_source, plan.code)


def run(plan: SearchPlan, index: store.Index, queries: DataFrame, scores: DataFrame | None = None) -> DataFrame:
    """Ranked hits of a rewritten plan: queries(qid, qpos, term, qtf) against an index."""
    post = index.postings
    if plan.push_terms:
        post = search.only_terms(post, queries)
    if plan.model == "mrf":
        c = search.cliques(queries)
        if plan.threshold is not None:
            c = cut(search.prune_cliques(c, index.terms, index.stats, plan.threshold), "cliques")  # few rows that four joins read
        scored = search.mrf(c, post, index.lengths, index.stats)
    else:
        f = search.bm25 if plan.model == "bm25" else search.query_likelihood
        scored = f(queries, post.select("term", "docno", "tf", "dl"), index.lengths, index.stats, index.terms)
    hits = search.top_k(scored, plan.depth)
    if plan.settings is None:
        return hits
    if scores is None:
        raise ValueError("settings need page scores")
    return pagescores.postprocess(hits.withColumn("doc_id", hits["docno"] - 1), scores, plan.settings, plan.depth, plan.k)
