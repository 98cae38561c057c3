"""Quality by compression: two zstandard dictionaries, one from good and one from bad text."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_of, trimmed


@dataclass(frozen=True)
class QualityModel:
    """Dictionaries and the calibration line; about 2 * dict_bytes in all."""

    good: bytes
    bad: bytes
    block: int
    level: int
    weights: tuple[float, ...]
    means: tuple[float, ...]
    scales: tuple[float, ...]


def held_out(doc_id: Column) -> Column:
    """True for the fifth of all ids that is never learnt from."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def _coder(dictionary: bytes, level: int) -> zstandard.ZstdCompressor:
    d = zstandard.ZstdCompressionDict(dictionary, dict_type=zstandard.DICT_TYPE_AUTO)
    d.precompute_compress(level=level)
    return zstandard.ZstdCompressor(level=level, dict_data=d, write_content_size=False, write_dict_id=False)


def _blocks(text: bytes, block: int, most: int | None = None) -> list[bytes]:
    """A text's blocks; of more than `most`, as many at even steps over the whole text."""
    n = -(-len(text) // block)
    at = range(n) if most is None or n <= most else [i * n // most for i in range(most)]
    return [text[i * block : (i + 1) * block] for i in at]


def _sizes(blocks: list[bytes], good: zstandard.ZstdCompressor, bad: zstandard.ZstdCompressor) -> tuple[float, float]:
    """(normalised difference, log of the better coder's bytes per byte), over the blocks of a text.

    Blocks keep the dictionaries at work: in one long frame the text itself would
    soon take their place.
    """
    g = b = n = 0
    for part in blocks:
        g += len(good.compress(part))
        b += len(bad.compress(part))
        n += len(part)
    if not n:
        return 0.0, 0.0
    return (b - g) / (b + g), math.log(min(b, g) / n)


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3) -> np.ndarray:
    """Newton's method; the classes weigh alike in neither way, so that scores are calibrated."""
    x1 = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(x1.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x1 @ w, -30, 30)))
        grad = x1.T @ (p - y) + ridge * len(y) * np.r_[0, w[1:]]
        hess = (x1 * (p * (1 - p))[:, None]).T @ x1 + np.eye(x1.shape[1]) * (ridge * len(y) + 1e-9)
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return w


def fit_quality(
    docs: DataFrame, labels: DataFrame, rows_per_class: int = 3000, dict_bytes: int = 112_640, block: int = 512, level: int = 3, blocks_per_row: int = 64
) -> QualityModel:
    """Fit on at most rows_per_class labelled documents of either class, and of each on at most blocks_per_row blocks.

    The sample is bounded by these two parameters, whatever the tables and texts: 196 MB
    at most with the defaults. Documents are picked by a hash of the id, never from
    held-out ids; of a text with more blocks those at even steps from its start to its end
    count. Half of the documents build the dictionaries; the other half the calibration,
    so that scores aren't flattered by text the dictionaries hold. Scoring reads all blocks.
    Ids with contradicting labels and null ids or labels are left out. Without both
    classes the model knows nothing and scores everything 0.5.
    """
    ids = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality"))
        .where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
        .groupBy("doc_id")
        .agg(F.min("quality").alias("quality"), F.max("quality").alias("_most"))
        .where("quality = _most")
        .drop("_most")
    )

    def cut_up(batches):
        for b in trimmed(batches):
            parts = [_blocks(t.encode("utf-8", "replace"), block, blocks_per_row) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("quality"), pa.array(parts, pa.list_(pa.binary()))], names=["doc_id", "quality", "blocks"])

    order = F.xxhash64(F.lit("quality"), "doc_id")
    picked = [ids.where(F.col("quality") == q).orderBy(order, "doc_id").limit(rows_per_class) for q in (0, 1)]
    sample = picked[0].unionByName(picked[1])  # 2 * rows_per_class ids at most
    rows = (
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(docs).alias("text"))
        .join(F.broadcast(sample), "doc_id")
        .groupBy("doc_id", "quality")
        .agg(F.min("text").alias("text"))
        .mapInArrow(cut_up, "doc_id long, quality int, blocks array<binary>")
        .orderBy(F.xxhash64(F.lit("part"), "doc_id"), "doc_id")
        .toArrow()
    )
    texts: dict[tuple[int, int], list[list[bytes]]] = {(q, h): [] for q in (0, 1) for h in (0, 1)}
    n_of = {0: 0, 1: 0}
    for q, blocks in zip(rows.column("quality").to_pylist(), rows.column("blocks").to_pylist()):
        texts[q, n_of[q] % 2].append(blocks)
        n_of[q] += 1
    if not all(texts[q, 0] and texts[q, 1] for q in (0, 1)):
        return QualityModel(b"", b"", block, level, (0.0,) * 3, (0.0,) * 2, (1.0,) * 2)
    dictionaries = []
    for q in (1, 0):
        parts = [p for t in texts[q, 0] for p in t]
        try:
            dictionaries.append(zstandard.train_dictionary(dict_bytes, parts).as_bytes())
        except zstandard.ZstdError:  # too little text to train on: the text itself
            dictionaries.append(b"".join(parts)[:dict_bytes].ljust(8))
    good, bad = (_coder(d, level) for d in dictionaries)
    x = np.array([_sizes(t, good, bad) for q in (0, 1) for t in texts[q, 1]])
    y = np.array([float(q) for q in (0, 1) for _ in texts[q, 1]])
    mean, scale = x.mean(0), x.std(0) + 1e-12
    w = _logistic((x - mean) / scale, y)
    if n_of[0] and n_of[1]:  # back to the classes' true shares among the labels
        counts = {r["quality"]: r["n"] for r in ids.groupBy("quality").agg(F.count("*").alias("n")).collect()}
        w[0] += math.log((counts[1] / counts[0]) / (len(texts[1, 1]) / len(texts[0, 1])))
    return QualityModel(dictionaries[0], dictionaries[1], block, level, tuple(w), tuple(mean), tuple(scale))


class _Scorer:
    """Scores of a list of texts, in one task."""

    def __init__(self, model: QualityModel):
        self.coders = (_coder(model.good, model.level), _coder(model.bad, model.level)) if model.good else None
        self.block = model.block
        self.w, self.mean, self.scale = (np.array(v) for v in (model.weights, model.means, model.scales))

    def column(self, texts: pa.Array) -> np.ndarray:
        """Scores of a column, a few hundred texts in Python at a time."""
        return np.concatenate([self(texts.slice(at, 500).to_pylist()) for at in range(0, len(texts), 500)] or [np.zeros(0)])

    def __call__(self, texts: list[str | None]) -> np.ndarray:
        """An empty text is no evidence either way: it gets the score of the mean."""
        if not texts:
            return np.zeros(0)
        x = np.array([_sizes(_blocks((t or "").encode("utf-8", "replace"), self.block), *self.coders) if self.coders else (0.0, 0.0) for t in texts])
        z = (x - self.mean) / self.scale
        z[[not t for t in texts]] = 0
        return 1 / (1 + np.exp(-np.clip(self.w[0] + z @ self.w[1:], -30, 30)))


def score_documents(docs: DataFrame, model: QualityModel, cut_at: float = 0.3) -> DataFrame:
    """One row per input row: doc_id, held_out, score, predicted.

    Nulls: a null id is not held out; a null text counts as empty. Repeated rows are
    scored each. Columns other than doc_id and text are not read.
    """
    return _scored(docs, model).select(
        F.col("doc_id"), held_out(F.col("doc_id")).alias("held_out"), "score",
        F.when(F.col("score") >= cut_at, 1).otherwise(0).cast("int").alias("predicted"),
    )


def _scored(docs: DataFrame, model: QualityModel) -> DataFrame:
    def run(batches):
        scorer = _Scorer(model)
        for batch in trimmed(batches):
            score = pa.array(scorer.column(batch.column("text")), pa.float64())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), score], names=["doc_id", "score"])

    return docs.select(F.col("doc_id"), text_of(docs).alias("text")).mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, score double")


def keep_good(docs: DataFrame, model: QualityModel, cut_at: float = 0.3) -> DataFrame:
    """The rows whose score reaches cut_at, with all their columns."""
    rows = docs.toDF(*[c if c == "text" else f"__{i}" for i, c in enumerate(docs.columns)])  # a name with a dot can't go to Arrow
    schema = rows.schema

    def run(batches):
        scorer = _Scorer(model)
        for batch in trimmed(batches):
            yield batch.filter(pa.array(scorer.column(batch.column("text")) >= cut_at))

    return rows.mapInArrow(run, schema).toDF(*docs.columns)
