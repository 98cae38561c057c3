"""Inverted index construction: the shuffle-sorted method, its variants, and the alternatives to it.

Every builder returns packed lists (PACKED) or rows that list_rows() turns into the
same lists: term, df, docnos, tfs.
"""

from __future__ import annotations

import heapq
import os
import pickle
import tempfile
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import cut
from . import analysis as an
from . import codecs

PACKED = "term string, block long, n int, first_docno long, last_docno long, b int, payload binary, bits long"
_PACKED = pa.schema([
    ("term", pa.string()), ("block", pa.int64()), ("n", pa.int32()), ("first_docno", pa.int64()), ("last_docno", pa.int64()), ("b", pa.int32()),
    ("payload", pa.binary()), ("bits", pa.int64()),
])
_ROWS = pa.schema([("term", pa.string()), ("docno", pa.int64()), ("tf", pa.int64())])
_CHUNK = pa.schema([("term", pa.string()), ("first_docno", pa.int64()), ("docnos", pa.list_(pa.int64())), ("tfs", pa.list_(pa.int64()))])
CHUNK = "term string, first_docno long, docnos array<long>, tfs array<long>"


class ListEncoder:
    """Turns postings that arrive by (term, docno) into packed blocks, holding one open list's last block at most.

    Lists that a batch completes are coded together. A list's df comes ahead of it, by
    markers (docno 0, tf a partial df) or as a column.
    """

    def __init__(self, n_docs: int, code: str = "golomb", block: int = 1 << 16):
        self.n_docs, self.code, self.block = n_docs, code, block
        self.term: str | None = None
        self.df = self.number = self.last = 0
        self.docnos = self.tfs = np.zeros(0, np.int64)

    def add(self, terms: pa.Array, docnos: np.ndarray, tfs: np.ndarray, dfs: np.ndarray) -> pa.RecordBatch | None:
        """The blocks that these rows complete."""
        if not len(docnos):
            return None
        coded = terms.dictionary_encode()
        idx = np.asarray(coded.indices)
        edge = np.r_[0, np.flatnonzero(np.diff(idx)) + 1]
        names = coded.dictionary.take(pa.array(idx[edge])).to_pylist()
        run = np.repeat(np.arange(len(edge)), np.diff(np.r_[edge, len(idx)]))
        mark = docnos == 0
        df = np.bincount(run[mark], tfs[mark], len(edge)).astype(np.int64)
        number, last = np.zeros(len(edge), np.int64), np.zeros(len(edge), np.int64)
        given = np.maximum.reduceat(np.where(mark, 0, dfs), edge)  # one df a list, where it is a column
        run, docnos, tfs = run[~mark], docnos[~mark], tfs[~mark]
        if self.term is not None:
            if self.term != names[0]:
                names, df, number, last, given = [self.term, *names], np.r_[0, df], np.r_[0, number], np.r_[0, last], np.r_[0, given]
                run = run + 1
            run = np.r_[np.zeros(len(self.docnos), run.dtype), run]
            docnos, tfs = np.r_[self.docnos, docnos], np.r_[self.tfs, tfs]
            df[0], number[0], last[0] = df[0] + self.df, self.number, self.last
        df = np.where(df > 0, df, given)
        has = np.bincount(run, minlength=len(names)) > 0
        if (has & (df == 0)).any():
            raise ValueError(f"postings of {names[int((has & (df == 0)).argmax())]!r} came before their df")
        out, whole = self._blocks(names, df, number, last, run, docnos, tfs, final=False)
        self.docnos, self.tfs = docnos[whole:], tfs[whole:]
        self.term, self.df = names[-1], int(df[-1])
        mine = (run[:whole] == len(names) - 1).sum()
        self.number = int(number[-1] + mine // self.block)
        self.last = int(docnos[whole - 1]) if mine else int(last[-1])
        return out

    def finish(self) -> pa.RecordBatch | None:
        """The open list's rest."""
        if self.term is None or not len(self.docnos):
            return None
        one = lambda x: np.array([x])
        return self._blocks([self.term], one(self.df), one(self.number), one(self.last), np.zeros(len(self.docnos), np.int64), self.docnos, self.tfs, final=True)[0]

    def _blocks(self, names, df, number, last, run, docnos, tfs, final: bool) -> tuple[pa.RecordBatch | None, int]:
        """Coded blocks of all lists but the last, and of that its full blocks (or all of it); how many postings they hold."""
        n_runs = np.bincount(run, minlength=len(names))
        start = np.cumsum(n_runs) - n_runs
        whole = len(run) if final else int(start[-1] + n_runs[-1] // self.block * self.block)
        if not whole:
            return None, 0
        run, d, t = run[:whole], docnos[:whole], tfs[:whole]
        place = np.arange(whole) - start[run]
        gaps = np.diff(d, prepend=0)
        gaps[place == 0] = d[place == 0] - last[run[place == 0]]
        edges = np.flatnonzero((place % self.block == 0))
        unit = run[edges]
        b = codecs.parameters(self.n_docs, df[unit]) if self.code in ("golomb", "rice") else np.zeros(len(unit), np.int64)
        if self.code == "rice":
            b = 1 << (codecs._length(b) - 1)
        bounds = np.r_[edges, whole]
        return _packed_batch(names, unit, number[unit] + place[edges] // self.block, gaps, d, t, b, bounds, self.code), whole


def _packed_batch(names, unit, number, gaps, docnos, tfs, b, bounds, code) -> pa.RecordBatch:
    data, offsets, bits = codecs.pack_lists(gaps, tfs, b, bounds, code)
    payload = pa.Array.from_buffers(pa.binary(), len(unit), [None, pa.py_buffer(offsets.astype(np.int32).tobytes()), pa.py_buffer(data.tobytes())])
    return pa.RecordBatch.from_arrays(
        [pa.array(names, pa.string()).take(pa.array(unit)), pa.array(number), pa.array(np.diff(bounds).astype(np.int32)), pa.array(docnos[bounds[:-1]]), pa.array(docnos[bounds[1:] - 1]), pa.array(b.astype(np.int32)), payload, pa.array(bits)],
        schema=_PACKED,
    )


def _whole(col: pa.Array) -> np.ndarray:
    """A column of whole numbers, null as 0."""
    return np.asarray(col.fill_null(0), np.int64)


def encode_sorted(rows: DataFrame, n_docs: int, code: str = "golomb", block: int = 1 << 16) -> DataFrame:
    """Packed lists from (term, docno, tf, df) rows that are sorted by (term, docno) in each partition.

    A term's df comes from marker rows (docno 0, tf a partial df) ahead of its
    postings, or from the df column. The open list lives on between batches.
    """

    def run(batches):
        enc = ListEncoder(n_docs, code, block)
        for batch in batches:
            out = enc.add(batch.column("term"), *(_whole(batch.column(c)) for c in ("docno", "tf", "df")))
            if out is not None:
                yield out
        out = enc.finish()
        if out is not None:
            yield out

    return rows.select("term", "docno", "tf", "df").mapInArrow(run, PACKED)


def _decoded(batches, code: str):
    """(term, docno, tf) batches of batches of packed blocks."""

    def decoded(part):
        n, b, first = (_whole(part.column(c)) for c in ("n", "b", "first_docno"))
        payload = part.column("payload")
        raw = [p.as_buffer() for p in payload]
        offsets = np.r_[0, np.cumsum([x.size for x in raw])]
        data = np.frombuffer(b"".join(raw), np.uint8)
        gaps, tfs = codecs.unpack_lists(data, offsets, n, b, code)
        start = np.cumsum(n) - n
        gaps[start] = 0
        docnos = np.cumsum(gaps)
        docnos += np.repeat(first - docnos[start], n)
        return pa.RecordBatch.from_arrays([part.column("term").take(pa.array(np.repeat(np.arange(len(n)), n))), pa.array(docnos), pa.array(tfs)], schema=_ROWS)

    for batch in batches:
        n = _whole(batch.column("n"))
        at = 0
        while at < len(n):
            upto = max(at + 1, int(np.searchsorted(np.cumsum(n[at:]), 1 << 18)) + at)
            yield decoded(batch.slice(at, upto - at))
            at = upto


def decode_lists(packed: DataFrame, code: str = "golomb") -> DataFrame:
    """(term, docno, tf) rows of packed lists; a batch's blocks are read side by side, about 2^18 postings at a time."""
    return packed.mapInArrow(lambda batches: _decoded(batches, code), "term string, docno long, tf long")


def roundtrip(rows: DataFrame, n_docs: int, codes: tuple[str, ...], block: int = 1 << 16) -> DataFrame:
    """(code, mismatches), of each task: how many of its postings, of those that went in and of those that came back, have no equal.

    Rows are those of encode_sorted. Each code packs them and reads its packed blocks
    back in the task that holds the list, next to the rows: nothing moves to be compared.
    """

    def run(batches):
        encoders = {code: ListEncoder(n_docs, code, block) for code in codes}
        held: dict[str, list[pa.RecordBatch]] = {code: [] for code in codes}
        odd: dict[str, Counter] = {code: Counter() for code in codes}

        def met(code: str, packed: pa.RecordBatch | None, last: bool = False):
            """Takes what came back off the rows held, in order; unlike rows count 1 and -1 until they meet their equal."""
            back = pa.Table.from_batches(list(_decoded([packed] if packed is not None else [], code)), _ROWS)
            went = pa.Table.from_batches(held[code], _ROWS)
            n = went.num_rows if last else min(back.num_rows, went.num_rows)
            one, two = went.slice(0, n), back
            if not one.equals(two):
                odd[code].update(zip(*(c.to_pylist() for c in one.columns)))
                odd[code].subtract(zip(*(c.to_pylist() for c in two.columns)))
            held[code] = went.slice(n).to_batches()

        for batch in batches:
            cols = [_whole(batch.column(c)) for c in ("docno", "tf", "df")]
            postings = batch.filter(pa.array(cols[0] != 0)).select(["term", "docno", "tf"]).cast(_ROWS)
            for code in codes:
                held[code].append(postings)
                packed = encoders[code].add(batch.column("term"), *cols)
                if packed is not None:
                    met(code, packed)
        for code in codes:
            met(code, encoders[code].finish(), last=True)
        yield pa.RecordBatch.from_arrays([pa.array(codes), pa.array([sum(map(abs, odd[code].values())) for code in codes], pa.int64())], names=["code", "mismatches"])

    return rows.select("term", "docno", "tf", "df").mapInArrow(run, "code string, mismatches long")


def list_rows(postings: DataFrame) -> DataFrame:
    """term, df, docnos and tfs as joined strings: one form to compare all builds in."""
    s = F.sort_array(F.collect_list(F.struct("docno", "tf")))
    return postings.groupBy("term").agg(F.count("*").alias("df"), s.alias("p")).select(
        "term", "df", F.array_join(F.transform("p", lambda x: x["docno"].cast("string")), ",").alias("docnos"),
        F.array_join(F.transform("p", lambda x: x["tf"].cast("string")), ",").alias("tfs"),
    )


# --- the method -------------------------------------------------------------------------------


def by_term_docno(rows: DataFrame, *leading: str, n: int | None = None) -> DataFrame:
    """All of a term in one partition, its rows by docno: the shuffle does the sorting."""
    keys = [*leading, "term"]
    dealt = rows.repartition(n, *keys) if n else rows.repartition(*keys)
    return dealt.sortWithinPartitions(*keys, "docno")


def build_sorted(docs: DataFrame, df_source: str = "marker", code: str = "golomb", block: int = 1 << 16, n: int | None = None) -> DataFrame:
    """Packed lists with sorting left to the shuffle and memory constant in a list's length.

    df_source says how a list's df is known before its postings: 'marker' (partial
    counts from the scan's tasks sort ahead), 'join' (an aggregate joined back) or
    'buffer' (a window that holds each list, the way that doesn't scale).
    """
    n_docs = docs.count()  # reads no column
    if df_source == "marker":
        rows = an.analyze_arrow(docs).where("kind <> 'l'").select("term", "docno", "tf", F.lit(None).cast("long").alias("df"))
        return encode_sorted(by_term_docno(rows, n=n), n_docs, code, block)
    post = an.analyze_arrow(docs, markers=False).where("kind = 'p'").select("term", "docno", "tf")
    if df_source == "join":
        post = cut(post, "postings")  # both sides read it: texts are analysed once
        rows = post.join(post.groupBy("term").agg(F.count("*").alias("df")), "term")
    elif df_source == "buffer":
        from pyspark.sql import Window

        rows = post.withColumn("df", F.count("*").over(Window.partitionBy("term")))
    else:
        raise ValueError(df_source)
    return encode_sorted(by_term_docno(rows, n=n), n_docs, code, block)


def build_positional(docs: DataFrame, n: int | None = None) -> DataFrame:
    """(term, docno, tf, positions, dl) rows by term and docno: the payload is the position array, dl the document's length."""
    return by_term_docno(an.analyze_arrow(docs, positional=True, markers=False).where("kind = 'p'").select("term", "docno", "tf", "positions", "dl"), n=n)


# --- the baseline and the alternatives ------------------------------------------------------------


def build_buffered(docs: DataFrame, order: str = "docno") -> DataFrame:
    """term, df, postings: each list is gathered and sorted in memory. Fails for frequent terms at scale; kept to compare."""
    post = an.term_frequencies(an.tokens(docs))
    p = F.collect_list(F.struct("docno", "tf"))
    if order == "tf":
        p = F.transform(F.sort_array(F.collect_list(F.struct((-F.col("tf")).alias("k"), "docno", "tf"))), lambda x: F.struct(x["docno"].alias("docno"), x["tf"].alias("tf")))
    else:
        p = F.sort_array(p)
    return post.groupBy("term").agg(F.count("*").alias("df"), p.alias("postings"))


def _chunks(docs: DataFrame, held: int) -> DataFrame:
    """Map side: sorted partial lists (term, first_docno, docnos, tfs), flushed when `held` postings are in memory."""

    def run(batches):
        lists: dict[str, list[tuple[int, int]]] = {}
        size = 0

        def flush():
            rows = []
            for t in sorted(lists):
                p = sorted(lists[t])
                rows.append((t, p[0][0], [x[0] for x in p], [x[1] for x in p]))
            lists.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _CHUNK)], schema=_CHUNK)

        for b in batches:
            for n, words in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                count: dict[str, int] = {}
                for w in words or ():
                    count[w] = count.get(w, 0) + 1
                for w, c in count.items():
                    lists.setdefault(w, []).append((n, c))
                size += len(count)
                if size >= held:
                    yield flush()
                    size = 0
        if lists:
            yield flush()

    return docs.select("docno", an.tokenize(F.col("text")).alias("words")).mapInArrow(run, CHUNK)


def _merge(chunks: DataFrame) -> DataFrame:
    """(term, docno, tf) rows from chunks that arrive by (term, first_docno); ranges that overlap are merged.

    Of the last term of a batch, what lies before its last chunk can be given out: all chunks to come begin later.
    """

    def run(batches):
        held = None
        for b in batches:
            n = np.diff(np.asarray(b.column("docnos").offsets))
            coded = b.column("term").dictionary_encode()
            rows = [np.repeat(np.asarray(coded.indices), n), np.asarray(b.column("docnos").flatten()), np.asarray(b.column("tfs").flatten())]
            names = coded.dictionary.to_pylist()
            if held is not None:
                if held[0] not in names:
                    names.append(held[0])
                rows = [np.r_[np.full(len(held[1]), names.index(held[0]), rows[0].dtype), rows[0]], np.r_[held[1], rows[1]], np.r_[held[2], rows[2]]]
            turn = np.r_[True, rows[0][1:] != rows[0][:-1]]  # terms come in order: a term's rows are together
            order = np.lexsort((rows[1], np.cumsum(turn)))
            idx, docno, tf = (x[order] for x in rows)
            open_from = int(np.flatnonzero(turn)[-1])
            safe = open_from + int(np.searchsorted(docno[open_from:], b.column("first_docno")[-1].as_py()))
            held = (names[int(idx[-1])], docno[safe:], tf[safe:])
            if safe:
                yield pa.RecordBatch.from_arrays([pa.array(names).take(pa.array(idx[:safe])), pa.array(docno[:safe]), pa.array(tf[:safe])], schema=_ROWS)
        if held is not None and len(held[1]):
            yield pa.RecordBatch.from_arrays([pa.array([held[0]] * len(held[1])), pa.array(held[1]), pa.array(held[2])], schema=_ROWS)

    return chunks.repartition("term").sortWithinPartitions("term", "first_docno").mapInArrow(run, "term string, docno long, tf long")


def build_local_merge(docs: DataFrame, mem_postings: int = 50_000) -> DataFrame:
    """Tasks build local indexes with flushes; their lists are merged by term. (term, docno, tf) rows."""
    return _merge(_chunks(docs, mem_postings))


def build_partial_lists(docs: DataFrame, held: int = 5_000_000) -> DataFrame:
    """Tasks emit one partial list a term, merged by term: the least that can be shuffled.

    A task holds its whole index while that has up to `held` postings; a larger one is given out in as many parts.
    """
    return _merge(_chunks(docs, held))


def build_doc_partitioned(docs: DataFrame, segments: int = 10) -> DataFrame:
    """The shuffle only deals analysed documents to segments; each segment's index is built alone. At most `segments` tasks work."""
    words = docs.select("docno", F.pmod("docno", F.lit(segments)).alias("seg"), an.tokenize(F.col("text")).alias("words"))
    schema = pa.schema([("seg", pa.int64()), *_ROWS])

    def run(key, table):
        rows = []
        for n, ws in sorted(zip(table.column("docno").to_pylist(), table.column("words").to_pylist())):
            count: dict[str, int] = {}
            for w in ws or ():
                count[w] = count.get(w, 0) + 1
            rows += [(w, n, c) for w, c in count.items()]
        rows.sort()
        cols = list(zip(*rows)) if rows else [[], [], []]
        return pa.table([pa.array([key[0].as_py()] * len(rows), pa.int64()), *(pa.array(c, f.type) for c, f in zip(cols, _ROWS))], schema=schema)

    return words.groupBy("seg").applyInArrow(run, "seg long, term string, docno long, tf long")


def build_external_sort(docs: DataFrame, run_size: int = 20_000) -> DataFrame:
    """By term only; each task sorts runs, spills them and merges them: what the shuffle would have done. (term, docno, tf) rows."""
    post = an.analyze_arrow(docs, markers=False).where("kind = 'p'").select("term", "docno", "tf").repartition("term")

    def run(batches):
        with tempfile.TemporaryDirectory() as folder:  # a task's own spill, gone with the task
            held, files = [], []

            def spill():
                held.sort()
                path = os.path.join(folder, str(len(files)))
                with open(path, "wb") as f:
                    for r in held:
                        pickle.dump(r, f)
                files.append(path)
                held.clear()

            def read(path):
                with open(path, "rb") as f:
                    while True:
                        try:
                            yield pickle.load(f)
                        except EOFError:
                            return

            for b in batches:
                held.extend(zip(*(b.column(i).to_pylist() for i in range(3))))
                if len(held) >= run_size:
                    spill()
            held.sort()
            out = []
            for r in heapq.merge(held, *map(read, files)):
                out.append(r)
                if len(out) == 10_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), _ROWS)], schema=_ROWS)
                    out = []
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out), _ROWS)], schema=_ROWS)

    return post.mapInArrow(run, "term string, docno long, tf long")


def build_blocked(docs: DataFrame, block_bits: int = 8, code: str = "golomb", long_list: int = 0) -> DataFrame:
    """Packed lists whose shuffle key is (term, docno >> block_bits): a frequent term is spread over many tasks.

    A list is its blocks in order. Codes are set by a block's own span and count, as a
    block is coded with no other in sight. With long_list only terms of at least that
    df (by the scan's markers) are blocked; all others are one block, number 0, coded over the whole collection.
    """
    rows = an.analyze_arrow(docs, markers=long_list > 0).where("kind <> 'l'").select("kind", "term", "docno", "tf")
    rows = cut(rows, "postings") if long_list else rows
    post = rows.where("kind = 'p'").drop("kind")
    block = F.shiftright("docno", block_bits)
    if long_list:
        # at most (postings / long_list) terms
        frequent = rows.where("kind = 'm'").groupBy("term").agg(F.sum("tf").alias("df")).where(F.col("df") >= long_list).select("term", F.lit(True).alias("_long"))
        post = post.join(frequent, "term", "left")
        post = post.withColumn("block", F.when(F.col("_long"), block).otherwise(0)).withColumn("span", F.when(F.col("_long"), F.lit(1 << block_bits)).otherwise(F.lit(docs.count())).cast("long")).drop("_long")
    else:
        post = post.withColumn("block", block).withColumn("span", F.lit(1 << block_bits).cast("long"))
    dealt = post.repartition("term", "block").sortWithinPartitions("term", "block", "docno")

    def run(batches):
        held = None
        for batch in batches:
            if held is not None:
                batch = pa.Table.from_batches([held, batch]).combine_chunks().to_batches()[0]
            key = np.asarray(batch.column("term").dictionary_encode().indices), _whole(batch.column("block"))
            turn = np.flatnonzero((np.diff(key[0]) != 0) | (np.diff(key[1]) != 0)) + 1
            at = int(turn[-1]) if len(turn) else 0
            if at:
                yield coded(batch.slice(0, at), np.r_[0, turn])
            held = batch.slice(at)
        if held is not None and held.num_rows:
            yield coded(held, np.array([0, held.num_rows]))

    def coded(rows, bounds):
        docno, tf, number, span = (_whole(rows.column(c)) for c in ("docno", "tf", "block", "span"))
        first, n = bounds[:-1], np.diff(bounds)
        gaps = np.diff(docno, prepend=0)
        gaps[first] = docno[first] - np.where(span[first] == 1 << block_bits, (number[first] << block_bits) - 1, 0)
        b = np.array([codecs.parameter(int(s), int(min(k, s))) for s, k in zip(span[first], n)], np.int64)
        b = 1 << (codecs._length(b) - 1) if code == "rice" else b
        return _packed_batch(rows.column("term").take(pa.array(first)).to_pylist(), np.arange(len(first)), number[first], gaps, docno, tf, b, bounds, code)

    return dealt.select("term", "docno", "tf", "block", "span").mapInArrow(run, PACKED)


def append_batch(generations: list[DataFrame], docs: DataFrame) -> list[DataFrame]:
    """A new generation of postings for new documents; older ones stay as they are."""
    rows = an.analyze_arrow(docs, markers=False).where("kind = 'p'").select("term", "docno", "tf")
    return [*generations, cut(by_term_docno(rows), "generation")]


def compact(generations: list[DataFrame]) -> DataFrame:
    """All generations as one, by term and docno; of none, no rows."""
    if not generations:
        return SparkSession.active().createDataFrame([], "term string, docno long, tf long")
    out = generations[0]
    for g in generations[1:]:
        out = out.unionByName(g)
    return by_term_docno(out)


def dgaps(postings: DataFrame) -> DataFrame:
    """postings with gap: docno less the one before it in the list, the first less 0."""
    from pyspark.sql import Window

    w = Window.partitionBy("term").orderBy("docno")
    return postings.withColumn("gap", F.col("docno") - F.lag("docno", 1, 0).over(w))


# --- vocabulary ---------------------------------------------------------------------------------------------


def front_coded(terms: DataFrame, block: int = 16) -> DataFrame:
    """(head, last, payload): sorted terms in blocks, each term but the first as what it shares with the one before and the rest."""

    def run(batches):
        held: list[str] = []

        def give(words):
            rows = [(head, codecs.front_decode(head, body)[-1], body) for head, body in codecs.front_code(words, block)]
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.string(), pa.string(), pa.binary()))], names=["head", "last", "payload"])

        for b in batches:
            held += b.column(0).to_pylist()
            full = len(held) // block * block
            if full:
                yield give(held[:full])
                held = held[full:]
        if held:
            yield give(held)

    return terms.select("term").repartitionByRange("term").sortWithinPartitions("term").mapInArrow(run, "head string, last string, payload binary")


def front_decoded(blocks: DataFrame) -> DataFrame:
    def run(batches):
        for b in batches:
            words = [w for h, p in zip(b.column("head").to_pylist(), b.column("payload").to_pylist()) for w in codecs.front_decode(h, p)]
            yield pa.RecordBatch.from_arrays([pa.array(words, pa.string())], names=["term"])

    return blocks.select("head", "payload").mapInArrow(run, "term string")


def lookup(blocks: DataFrame, terms: DataFrame) -> DataFrame:
    """Those of a few terms that the vocabulary has: only blocks whose range can hold one are decoded."""
    t = F.broadcast(terms.select(F.col("term").alias("_t")).distinct())
    near = blocks.join(t, (F.col("_t") >= F.col("head")) & (F.col("_t") <= F.col("last")), "left_semi")
    return front_decoded(near).join(t.withColumnRenamed("_t", "term"), "term", "left_semi")
