"""SentencePiece encoding as a streaming Viterbi search, and decoding."""

from __future__ import annotations

import hashlib
import os
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import trimmed, worker_cache

SPACE = "▁"  # what a blank is written as in pieces


class Vocabulary:
    """Pieces, their merge order and their bytes, read from a public model: a file's path or what is in it."""

    def __init__(self, model: str | bytes):
        sp = sentencepiece.SentencePieceProcessor(**{"model_file" if isinstance(model, str) else "model_proto": model})
        self.sp, n = sp, sp.get_piece_size()
        self.ids: dict[str, int] = {}
        self.raw: list[bytes] = [b""] * n
        self.byte_ids = [sp.unk_id()] * 256
        for i in range(n):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.byte_ids[int(piece[3:5], 16)] = i
                self.raw[i] = bytes([int(piece[3:5], 16)])
            elif not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)):
                self.ids[piece] = i
                self.raw[i] = piece.replace(SPACE, " ").encode()
        self.rank = {p: -sp.get_score(i) for p, i in self.ids.items()}
        self.endings: dict = {}  # a tree of the pieces read backwards; under 0 a piece's id
        for p, i in self.ids.items():
            node = self.endings
            for c in reversed(p):
                node = node.setdefault(c, {})
            node[0] = i
        self.longest = max(map(len, self.ids), default=1)
        self.splits_at_space = not any(re.search(f"[^{SPACE}]{SPACE}", p) for p in self.ids)

    def word_pattern(self) -> re.Pattern | None:
        """Splits only where no piece goes across: before blanks, and between characters that no chain of pieces ties together."""
        if not self.splits_at_space:
            return None
        tie: dict[str, str] = {}

        def find(c: str) -> str:
            while tie.setdefault(c, c) != c:
                c = tie[c]
            return c

        for p in self.ids:
            for a, b in zip(p, p[1:]):
                if a != SPACE and b != SPACE and (x := find(a)) != (y := find(b)):
                    tie[y] = x
        roots = [find(c) for c in list(tie)]
        largest = max(set(roots), key=roots.count, default="")
        word = re.escape("".join(sorted(c for c in tie if find(c) == largest)))
        return re.compile(f"{SPACE}*[{word}]+|{SPACE}*[^{word}{SPACE}]+|{SPACE}+") if word else None

    def prepare(self, text: str) -> str:
        """The model's own normalisation: blanks as pieces write them, one put in front."""
        return SPACE + text.replace(" ", SPACE) if text else ""


def merge(symbols: list[str], rank: dict[str, float]) -> list[str]:
    """Merges of a short string: the best pair first, the leftmost of equals."""
    symbols = list(symbols)
    while len(symbols) > 1:
        best, at = None, -1
        for i in range(len(symbols) - 1):
            r = rank.get(symbols[i] + symbols[i + 1])
            if r is not None and (best is None or r < best):
                best, at = r, i
        if at < 0:
            break
        symbols[at : at + 2] = [symbols[at] + symbols[at + 1]]
    return symbols


class StreamingViterbi:
    """Best paths over a sliding window; ids leave as soon as all live paths agree on a boundary.

    State: for each of the last `longest` boundaries the piece that ends there on its
    best path. For these vocabularies a path is best if each two neighbours on it stay
    apart when their characters are merged alone; that holds for one piece a boundary,
    so the ids are the reference encoder's. A boundary that every live path runs
    through is final, what lies before it is given out and forgotten: the window is
    bounded by the longest piece, not by the text.
    """

    CACHE = 200_000  # in a generation; the one before is kept, so what is used often stays

    def __init__(self, vocabulary: Vocabulary):
        self.v = vocabulary
        self.apart: dict[int, bool] = {}  # by both ids in one number
        self.older: dict[int, bool] = {}
        self.pieces = {i: p for p, i in vocabulary.ids.items()}
        self.whole: dict[int, bool] = {}
        self.others: dict[str, int] = {}  # characters that are no piece get ids past all pieces
        self.reset()

    def reset(self) -> None:
        self.text = ""  # characters from boundary `done` on
        self.done = 0  # the last final boundary, of all text fed
        self.back = [0]  # by boundary, from `done` on: where the piece that ends here starts
        self.last = [-1]  # and that piece; -1 where nothing goes before

    def _is_whole(self, i: int) -> bool:
        p = self.pieces[i]
        got = self.whole[i] = len(p) == 1 or merge(list(p), self.v.rank) == [p]
        return got

    def _stay_apart(self, a: int, b: int) -> bool:
        key = a << 32 | b
        got = self.older.get(key)
        if got is None:
            x, y = self.pieces[a], self.pieces[b]
            got = merge(list(x + y), self.v.rank) == [x, y]
        if len(self.apart) >= self.CACHE:
            self.older = dict(self.apart)
            self.apart.clear()  # the same dict: a search under way holds its lookup
        self.apart[key] = got
        return got

    def _other(self, c: str) -> int:
        i = self.others.get(c)
        if i is None:
            i = self.others[c] = len(self.v.raw) + len(self.others)
            self.pieces[i] = c
        return i

    def _advance(self, to: int) -> None:
        """Best pieces for every boundary up to `to`, counted from `done`."""
        text, back, last, endings = self.text, self.back, self.last, self.v.endings
        whole, apart = self.whole.get, self.apart.get
        for end in range(len(back), to + 1):
            node, start = endings, end
            while start:
                start -= 1
                node = node.get(text[start]) if node else None
                if node is None:
                    if start + 1 < end:
                        raise AssertionError("every boundary has a best path")
                    piece = self._other(text[start])
                else:
                    piece = node.get(0)
                    if piece is None:
                        if start + 1 < end:
                            continue
                        piece = self._other(text[start])  # a character that only longer pieces hold
                ok = whole(piece)
                if not (self._is_whole(piece) if ok is None else ok):
                    continue
                before = last[start]
                if before >= 0:  # a final boundary keeps the piece before it for this
                    ok = apart(before << 32 | piece)
                    if not (self._stay_apart(before, piece) if ok is None else ok):
                        continue
                back.append(start)
                last.append(piece)
                break
            else:
                raise AssertionError("every boundary has a best path")

    def _converged(self) -> int:
        """The last boundary that all live paths run through."""
        end = len(self.back) - 1
        live = set(range(max(0, end - self.v.longest + 1), end + 1))
        while len(live) > 1:
            top = max(live)
            live.discard(top)
            live.add(self.back[top])
        return live.pop()

    def _give(self, to: int) -> list[int]:
        path, at, n = [], to, len(self.v.raw)
        while at > 0:
            path.append(self.last[at])
            at = self.back[at]
        path.reverse()
        if path and max(path) >= n:  # bytes for what is no piece
            path = [x for i in path for x in ([i] if i < n else [self.v.byte_ids[b] for b in self.pieces[i].encode("utf-8", "replace")])]
        if to == len(self.text):
            self.text, self.back, self.last = "", [0], self.last[to:]
        else:
            self.text = self.text[to:]
            self.back = [0, *(x - to for x in self.back[to + 1 :])]
            self.last = self.last[to:]
        self.done += to
        return path

    def feed(self, text: str) -> list[int]:
        """Ids that text makes final."""
        out: list[int] = []
        step = 4 * self.v.longest
        for i in range(0, len(text), step):
            self.text += text[i : i + step]
            self._advance(len(self.text))
            if len(self.text) >= step and (to := self._converged()):
                out += self._give(to)
        return out

    def finish(self) -> list[int]:
        out = self._give(len(self.text))
        self.reset()
        return out


class Encoder:
    """Texts to ids. Where no piece goes across a boundary all paths run through it, so words
    are final one by one and are remembered, up to twice CACHE of them."""

    CACHE = 125_000  # in a generation, as above

    def __init__(self, model: str | bytes):
        self.v = Vocabulary(model)
        self.search = StreamingViterbi(self.v)
        self.known: dict[str, tuple[int, ...]] = {}
        self.older: dict[str, tuple[int, ...]] = {}
        self.lost = False  # whether a word since the last reset doesn't decode to itself
        pattern = self.v.word_pattern()
        self.words = pattern.findall if pattern else (lambda s: [s] if s else [])

    def word(self, s: str) -> tuple[int, ...]:
        ids = self.older.get(s)
        if ids is None:
            ids = tuple(self.search.feed(s) + self.search.finish())
        if b"".join([self.v.raw[i] for i in ids]) != s.replace(SPACE, " ").encode("utf-8", "surrogatepass"):
            self.lost = True  # such a word is never remembered, so that each text with it tells
        elif len(s) <= 64:
            if len(self.known) >= self.CACHE:
                self.older = dict(self.known)
                self.known.clear()  # the same dict: into() holds its lookup
            self.known[s] = ids
        return ids

    def into(self, text: str, out: array) -> int:
        """Append the ids of a text; how many."""
        was, get, extend, word = len(out), self.known.get, out.extend, self.word
        for s in self.words(self.v.prepare(text)):
            extend(get(s) or word(s))
        return len(out) - was

    def checked(self, text: str, out: array) -> tuple[int, bool]:
        """into(), and whether the ids decode to the text again: words do one by one, checked when they are first met."""
        self.lost = False
        n = self.into(text, out)
        return n, not self.lost and SPACE not in text

    def encode(self, text: str | None) -> list[int]:
        out = array("i")
        self.into(text or "", out)
        return out.tolist()

    def decode(self, ids: Iterator[int]) -> str:
        """The text of ids; bytes that are no UTF-8 become replacement characters."""
        raw = self.v.raw
        return b"".join([raw[i] for i in ids]).decode("utf-8", "replace")[1:]


def _encoder(model: bytes) -> Encoder:
    """One encoder for each Python worker: what it has learnt of words serves its next task."""
    held, key = worker_cache(), hashlib.sha256(model).hexdigest()
    if key not in held:
        held[key] = Encoder(model)
    return held[key]


def _shipped(spark: SparkSession, model_file: str):
    """The model's bytes for all executors: read once, where the driver finds the file, or else by Spark. A model is about a megabyte, whatever the data."""
    if os.path.exists(model_file):
        with open(model_file, "rb") as f:
            model = f.read()
    else:
        model = bytes(spark.read.format("binaryFile").load(model_file).select("content").first()[0])
    return spark.sparkContext.broadcast(model)


def encode_column(docs: DataFrame, model_file: str, text: str = "text", check: bool = True) -> DataFrame:
    """docs' other columns plus n_ids, ids and, if check, round_trip (decoding gave the text again).

    A null text is an empty one: no ids. A literal U+2581 reads back as a blank, as it
    does with the reference library, and counts as no round trip. Whole texts, of any
    length, are encoded. model_file is a path of the driver's, or one that Spark reads;
    executors get the model from there. Columns named n_ids, ids or round_trip are replaced.
    """
    keep = [c for c in docs.columns if c not in (text, "n_ids", "ids", "round_trip")]
    inside = [f"__{i}" for i in range(len(keep))]  # a name with a dot can't go to Arrow
    schema = ", ".join([f"{n} {dict(docs.dtypes)[c]}" for n, c in zip(inside, keep)] + ["n_ids long", "ids array<int>"] + ["round_trip boolean"] * check)
    names = [*inside, "n_ids", "ids", *["round_trip"] * check]
    model = _shipped(docs.sparkSession, model_file)

    def run(batches):
        coder = _encoder(model.value)
        for whole in trimmed(batches):
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                ids, ends, ok = array("i"), [0], []
                for t in batch.column(len(keep)).to_pylist():
                    n, same = coder.checked(t, ids)
                    ends.append(ends[-1] + n)
                    ok.append(same)
                ends = np.array(ends, np.int32)
                cols = [*batch.columns[: len(keep)], pa.array(np.diff(ends).astype(np.int64)), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.frombuffer(ids, np.int32)))]
                yield pa.RecordBatch.from_arrays(cols + [pa.array(ok, pa.bool_())] * check, names=names)

    rows = docs.select(*[docs[f"`{c}`"].alias(n) for n, c in zip(inside, keep)], F.coalesce(docs[text].cast("string"), F.lit("")).alias("_text"))
    return rows.mapInArrow(run, schema).toDF(*keep, "n_ids", "ids", *["round_trip"] * check)


def decode_column(rows: DataFrame, model_file: str, ids: str = "ids", text: str = "text") -> DataFrame:
    """rows with ids turned back into text; null ids give a null text."""
    keep = [c for c in rows.columns if c != text]
    model = _shipped(rows.sparkSession, model_file)

    def run(batches):
        coder = _encoder(model.value)
        for batch in batches:
            out = [None if x is None else coder.decode(x) for x in batch.column(keep.index(ids)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.string())], names=[*keep, text])

    return rows.select(*keep).mapInArrow(run, ", ".join(f"`{c}` {dict(rows.dtypes)[c]}" for c in keep) + f", {text} string")
