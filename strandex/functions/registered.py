"""SQL functions that Catalyst inlines, so that plain SQL can state the methods; and table functions."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

# name(arguments) -> type: body. Decimal literals are written as doubles throughout.
FUNCTIONS = {
    "idf(n DOUBLE, df DOUBLE)": ("DOUBLE", "ln(1D + (n - df + 0.5D) / (df + 0.5D))"),
    "bm25_term(tf DOUBLE, dl DOUBLE, avgdl DOUBLE, n DOUBLE, df DOUBLE)": ("DOUBLE", "ln(1D + (n - df + 0.5D) / (df + 0.5D)) * tf * 1.5D / (tf + 0.5D * (0.7D + 0.3D * dl / avgdl))"),
    "ql_term(tf DOUBLE, cf DOUBLE, c DOUBLE)": ("DOUBLE", "ln(1D + tf * c / (1000D * cf))"),
    "ql_length_part(m DOUBLE, dl DOUBLE)": ("DOUBLE", "m * ln(1000D / (dl + 1000D))"),
    "golomb_b(n DOUBLE, df DOUBLE)": ("BIGINT", "CASE WHEN df >= n THEN 1 ELSE CAST(ceil(ln(2D - df / n) / -ln(1D - CASE WHEN df < n THEN df / n ELSE 0.5D END)) AS BIGINT) END"),
    "gamma_bits(x BIGINT)": ("BIGINT", "2 * (length(bin(x)) - 1) + 1"),
    "delta_bits(x BIGINT)": ("BIGINT", "length(bin(x)) - 1 + 2 * (length(bin(length(bin(x)))) - 1) + 1"),
    "golomb_bits(gap BIGINT, b BIGINT)": (
        "BIGINT",
        "CAST(floor((gap - 1) / b) AS BIGINT) + 1 + CASE WHEN b = 1 THEN 0 WHEN (gap - 1) % b < shiftleft(1L, length(bin(b - 1))) - b THEN length(bin(b - 1)) - 1 ELSE length(bin(b - 1)) END",
    ),
    "zscore(s DOUBLE, m DOUBLE, sd DOUBLE)": ("DOUBLE", "CASE WHEN sd > 0 THEN (s - m) / sd ELSE 0D END"),
    "rescored(s DOUBLE, q DOUBLE, a DOUBLE)": ("DOUBLE", "s * pow(q, a)"),
    "ndcg_gain(rel DOUBLE, r DOUBLE)": ("DOUBLE", "rel / log2(r + 1D)"),
    "phrase_count(a ARRAY<INT>, b ARRAY<INT>)": ("INT", "size(array_intersect(transform(a, p -> p + 1), b))"),
    "near_count(a ARRAY<INT>, b ARRAY<INT>, w INT)": ("INT", "size(array_intersect(a, flatten(transform(b, r -> filter(sequence(r - w + 1, r + w - 1), p -> p <> r)))))"),
}


@udtf(returnType="pos int, term string")
class Analyze:
    """analyze(text): its terms with their positions."""

    def eval(self, text: str):
        for i, m in enumerate(re.findall(r"[^\W_]+", (text or "").lower())):
            yield i, m


@udtf(returnType="docno bigint, tf bigint")
class ReadList:
    """read_list(path, term): a list's postings, fetched by byte offset from raw postings files."""

    def eval(self, path: str, term: str):
        import numpy as np

        from ..operators import codecs
        from ..sources import rawpostings

        for name in rawpostings.file_names(path):
            for batch in rawpostings.read_blocks(path, name, (term,)):
                for r in batch.to_pylist():
                    raw = np.frombuffer(r["payload"], np.uint8)
                    gaps, tfs = codecs.unpack_lists(raw, np.array([0, len(raw)]), np.array([r["n"]]), np.array([r["b"]]), "golomb")
                    gaps[0] = r["first_docno"]
                    yield from zip(np.cumsum(gaps).tolist(), tfs.tolist())


def golomb_list(n_docs: int):
    """An aggregate for group by term: golomb_list(n_docs)(docno, tf) packs a list's postings as bytes, whatever order they come in."""
    import numpy as np
    from pyspark.sql.functions import pandas_udf

    from ..operators import codecs

    def packed(docno: pd.Series, tf: pd.Series) -> bytes:
        order = np.argsort(docno.to_numpy(), kind="stable")
        d, t = docno.to_numpy()[order].astype(np.int64), tf.to_numpy()[order].astype(np.int64)
        data, _, _ = codecs.pack_lists(np.diff(d, prepend=0), t, codecs.parameters(n_docs, np.array([len(d)])), np.array([0, len(d)]), "golomb")
        return data.tobytes()

    return pandas_udf(packed, "binary")


def register_functions(spark: SparkSession) -> None:
    for head, (kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURNS {kind} RETURN {body}")
    spark.udtf.register("analyze", Analyze)
    spark.udtf.register("read_list", ReadList)
