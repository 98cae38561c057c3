"""Exact Jaccard join on word shingles with count-vector trees."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut, discard, release
from .common import components, quoted, text_of, trimmed, worker_cache

WIDTH = 5
GROUPS = 512  # coordinates of a count vector
SHORT = 2048  # shingles up to which a set's finest counts are kept as a list of groups, in 1 << 16 groups
LONG = 2048  # groups in which longer sets are counted
HEAVY = 1 << 19  # shingles that the order may put last; any such set gives the same links
BLOCK = 2000  # members of a unit

_U = np.uint64
_P, _C = _U(0x9E3779B97F4A7C15), _U(0xD1B54A32D192ED03)


def _mixed(x: np.ndarray) -> np.ndarray:
    """A well-spread 64-bit value of each."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_FOLDED = _mixed(np.arange(1, 257, dtype=_U) * _P)
_FOLDED[65:91] = _FOLDED[97:123]  # A-Z as a-z
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
_FOLDED[_SPACE] = 0
_INVERSE = _U(pow(int(_P), -1, 1 << 64))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the byte multiplier and of its inverse, kept by the worker up to 2^20 of them."""
    kept = worker_cache().get("powers")
    if kept is None or len(kept[0]) < n:
        kept = tuple(np.multiply.accumulate(np.r_[_U(1), np.full(max(n, 1 << 20) - 1, x, _U)]) for x in (_P, _INVERSE))
        if n <= 1 << 20:
            worker_cache()["powers"] = kept
    return kept[0][:n], kept[1][:n]


def _distinct(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    first = np.ones(len(x), bool)
    np.not_equal(x[1:], x[:-1], out=first[1:])
    return x[first]


def shingle_sets(texts: list[str], width: int = WIDTH) -> list[np.ndarray]:
    """For each text its sorted distinct shingle hashes (64 bits).

    Words are hashed all at once: sums of byte values times powers, differences of
    running sums, and the powers divided out again.
    """
    out: list[np.ndarray] = []
    at = 0
    while at < len(texts):
        upto, size = at, 0
        while upto < len(texts) and (upto == at or size < 1 << 19):
            size += len(texts[upto])
            upto += 1
        out += _shingle_slice([t.encode("utf-8", "replace") for t in texts[at:upto]], width)
        at = upto
    return out


def _shingle_slice(texts: list[bytes], width: int) -> list[np.ndarray]:
    raw = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    gap = _SPACE[raw]
    turns = np.flatnonzero(gap[1:] != gap[:-1]) + 1
    turns = turns if gap[0] else np.r_[0, turns]
    starts, ends = turns[::2], turns[1::2]  # the last byte is a gap
    bounds = np.cumsum([0] + [len(t) + 1 for t in texts])
    words_at = np.searchsorted(starts, bounds)
    power, back = _powers(len(raw))
    if len(starts):
        sums = np.add.reduceat(_FOLDED[raw] * power, starts)  # the gap after a word adds nothing
        word = _mixed(sums * back[starts] + (ends - starts).astype(_U) * _C)
    else:
        word = np.zeros(0, _U)
    roll = np.zeros(max(0, len(word) - width + 1), _U)
    for k in range(width):
        roll = roll * _C + word[k : k + len(roll)]
    roll = _mixed(roll)
    out = []
    for lo, hi in zip(words_at[:-1].tolist(), words_at[1:].tolist()):
        if hi - lo >= width:
            out.append(_distinct(roll[lo : hi - width + 1]))
        elif hi > lo:  # fewer words: the whole sequence is the one shingle
            x = np.zeros(1, _U)
            for k in range(lo, hi):
                x = x * _C + word[k]
            out.append(_mixed(x + _U(hi - lo)))
        else:
            out.append(np.zeros(0, _U))
    return out


def _needed(n: int, percent: int) -> int:
    """The least overlap that a set of n must have with any set that it links with."""
    return -(-percent * n // 100)


def _signatures(s: np.ndarray, heavy: np.ndarray, percent: int) -> np.ndarray:
    """The first n - needed + 1 shingles in the common order: heavy ones last, else by hash.

    Two sets that link have one of these in common, whatever set `heavy` is.
    """
    if len(heavy) and len(s):
        at = np.searchsorted(heavy, s)
        is_heavy = heavy[np.minimum(at, len(heavy) - 1)] == s
        s = np.concatenate([s[~is_heavy], s[is_heavy]])
    return s[: len(s) - _needed(len(s), percent) + 1] if len(s) else s


def point_of(s: np.ndarray) -> bytes:
    """How many shingles fall into each group of hashes, as fine as it pays: the point that a tree indexes, unfolded.

    Groups are ranges of hashes, so finer ones add up to coarser ones. Short sets list
    the groups of their shingles, in order; long ones hold counts.
    """
    if len(s) <= SHORT:
        return (s >> _U(48)).astype(np.uint16).tobytes()
    return np.bincount((s >> _U(65 - LONG.bit_length())).astype(np.int64), minlength=LONG).astype(np.uint32).tobytes()


class Points:
    """Points of a few sets: folded to count vectors for a tree, and the finest overlap bound of two of them."""

    def __init__(self, packed: list[bytes], sizes: np.ndarray):
        self.packed, self.sizes = packed, sizes
        short = sizes <= SHORT
        kind = np.uint16 if sizes.max(initial=0) < 1 << 16 else np.uint32  # no count can pass a set's size
        self.counts = np.zeros((len(sizes), GROUPS), kind)
        rows = np.flatnonzero(short)
        if len(rows):
            groups = np.frombuffer(b"".join(packed[i] for i in rows), np.uint16).astype(np.int64) >> 17 - GROUPS.bit_length()
            at = np.repeat(np.arange(len(rows)), sizes[rows]) * GROUPS + groups
            self.counts[rows] = np.bincount(at, minlength=len(rows) * GROUPS).reshape(-1, GROUPS)
        for i in np.flatnonzero(~short):
            self.counts[i] = np.frombuffer(packed[i], np.uint32).reshape(GROUPS, -1).sum(1)
        self.known: dict[int, np.ndarray] = {}

    def _fine(self, i: int, listed: bool) -> np.ndarray:
        key = 2 * i + listed
        if key not in self.known:
            if self.sizes[i] > SHORT:
                x = np.frombuffer(self.packed[i], np.uint32)
            else:
                x = np.frombuffer(self.packed[i], np.uint16).astype(np.int64)
                if listed:  # each with its number among equal ones: common ones are the sum of minima
                    first = np.r_[True, x[1:] != x[:-1]] if len(x) else np.zeros(0, bool)
                    at = np.arange(len(x))
                    x = x << 12 | (at - np.maximum.accumulate(np.where(first, at, 0)))
                else:
                    x = np.bincount(x >> 17 - LONG.bit_length(), minlength=LONG)
            self.known[key] = x
        return self.known[key]

    def overlap(self, i: int, j: int) -> int:
        """No less than what sets i and j have in common."""
        if self.sizes[i] <= SHORT and self.sizes[j] <= SHORT:
            x = np.sort(np.concatenate([self._fine(i, True), self._fine(j, True)]))
            return int((x[1:] == x[:-1]).sum())
        return int(np.minimum(self._fine(i, False), self._fine(j, False)).sum())


class CountTree:
    """An R-tree over count vectors, packed in one go: sorted by size, then halved along the widest coordinate."""

    LEAF = 48

    def __init__(self, points: np.ndarray, sizes: np.ndarray, percent: int):
        self.points, self.sizes, self.percent = points, sizes, percent
        self.order = np.argsort(sizes, kind="stable")
        self.nodes: list[tuple] = []  # (lo, hi, upper corner, least size, largest size, left, right)
        self.root = self._pack(0, len(sizes)) if len(sizes) else -1

    def _pack(self, lo: int, hi: int) -> int:
        mine = self.order[lo:hi]
        s = self.sizes[mine]
        left = right = -1
        if hi - lo <= self.LEAF:
            self.nodes.append((lo, hi, self.points[mine].max(0) if len(self.sizes) > self.LEAF else None, int(s.min()), int(s.max()), left, right))
            return len(self.nodes) - 1
        p = self.points[mine]
        spread = np.r_[(p.max(0) - p.min(0)).astype(np.int64), (int(s.max()) - int(s.min())) // 4]
        axis = int(spread.argmax())
        key = s if axis == p.shape[1] else p[:, axis]
        self.order[lo:hi] = mine[np.argsort(key, kind="stable")]
        mid = (lo + hi) // 2
        left, right = self._pack(lo, mid), self._pack(mid, hi)
        self.nodes.append((lo, hi, p.max(0), int(s.min()), int(s.max()), left, right))
        return len(self.nodes) - 1

    def pairs(self):
        """(i, j, likeness) arrays, two leaves at a time, of all pairs whose overlap bound, the sum of coordinate minima, lets them link.

        The tree is joined with itself: two nodes are opened only if their corners'
        bound allows a link between any of their members.
        """
        q, work = self.percent, [(self.root, self.root)] if self.root >= 0 else []
        while work:
            x, y = work.pop()
            lo, hi, upper, least, largest, left, right = self.nodes[x]
            lo2, hi2, upper2, least2, largest2, left2, right2 = self.nodes[y]
            if 100 * min(largest, largest2) < q * max(least, least2):
                continue
            if x != y and (100 + q) * min(int(np.minimum(upper, upper2).sum()), largest, largest2) < q * (least + least2):
                continue
            if left >= 0 or left2 >= 0:
                if x == y:
                    work += [(left, left), (left, right), (right, right)]
                elif left >= 0 and (left2 < 0 or hi - lo >= hi2 - lo2):
                    work += [(left, y), (right, y)]
                else:
                    work += [(x, left2), (x, right2)]
                continue
            a, b = self.order[lo:hi], self.order[lo2:hi2]
            r, c = np.triu_indices(len(a), 1) if x == y else np.indices((len(a), len(b))).reshape(2, -1)
            i, j = a[r], b[c]
            si, sj = self.sizes[i], self.sizes[j]
            near = 100 * np.minimum(si, sj) >= q * np.maximum(si, sj)
            i, j, si, sj = i[near], j[near], si[near], sj[near]
            if not len(i):
                continue
            bound = np.minimum(self.points[i], self.points[j]).sum(1, dtype=np.int64)
            may = (100 + q) * bound >= q * (si + sj)
            if may.any():
                yield i[may], j[may], bound[may] / (si[may] + sj[may] - bound[may])


def _links(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    x = np.sort(np.concatenate([a, b]))
    both = int((x[1:] == x[:-1]).sum())
    return 100 * both >= percent * (len(a) + len(b) - both)


def _forest(tree: CountTree, group: np.ndarray, test) -> list[tuple[int, int, float]]:
    """Pairs that pass the test and join two groups, the most alike of two leaves first; `group` becomes the joined groups.

    Pairs of a group already joined aren't tested: m copies cost about m tests.
    """
    edges = []
    for i, j, like in tree.pairs():
        apart = group[i] != group[j]
        if not apart.any():
            continue
        i, j, like = i[apart], j[apart], like[apart]
        order = np.argsort(-like, kind="stable")
        i, j, like = i[order], j[order], like[order]
        while len(i):
            a, b = int(i[0]), int(j[0])
            if test(a, b):
                edges.append((a, b, float(like[0])))
                group[group == max(group[a], group[b])] = min(group[a], group[b])
                apart = group[i] != group[j]
                i, j, like = i[apart], j[apart], like[apart]
            else:
                i, j, like = i[1:], j[1:], like[1:]
    return edges


def _runs(batches, *keys: str):
    """(table, edges): whole runs of equal keys, edges their bounds. Rows come sorted by the keys; a run goes on over batches."""
    held: list[pa.RecordBatch] = []
    last = None

    def whole(parts):
        t = pa.Table.from_batches(parts)
        turn = np.any([np.diff(np.asarray(t.column(k))) != 0 for k in keys], axis=0)
        return t, [0, *(np.flatnonzero(turn) + 1).tolist(), t.num_rows]

    for b in trimmed(batches):
        if not b.num_rows:
            continue
        cols = [np.asarray(b.column(k)) for k in keys]
        cuts = np.flatnonzero(np.any([np.diff(c) != 0 for c in cols], axis=0)) + 1
        at = int(cuts[-1]) if len(cuts) else 0
        if at or (held and tuple(c[0] for c in cols) != last):
            yield whole([*held, b.slice(0, at)])
            held = []
        held.append(b.slice(at))
        last = tuple(c[-1] for c in cols)
    if held:
        yield whole(held)


def _by_size(edges: list[int], sizes: np.ndarray, most: int):
    """Neighbouring runs taken together up to `most` in size, or one run: lists of bounds."""
    out, held = [edges[0]], 0
    for lo, hi in zip(edges[:-1], edges[1:]):
        size = int(sizes[lo:hi].sum())
        if held and held + size > most:
            yield out
            out, held = [lo], 0
        out.append(hi)
        held += size
    if len(out) > 1:
        yield out


def _digest(s: np.ndarray) -> tuple[int, int]:
    one, two = _mixed(s + _P), _mixed(s ^ _C)
    return int((one.sum(dtype=_U) + _U(len(s))).astype(np.int64)), int(two.sum(dtype=_U).astype(np.int64))


def _heavy_shingles(rows: DataFrame, percent: int) -> np.ndarray:
    """Shingles that many distinct documents hold, counted over all documents, at most HEAVY of them.

    A task counts its distinct documents' shingles and drops counts below 3 before they
    move (lossy counting). They only
    order signatures, so what they miss costs time, never a link.
    """
    def run(batches):
        seen, held = {}, 0
        for b in trimmed(batches):
            for s in shingle_sets(b.column("text").to_pylist()):
                seen[_digest(s)] = s
                held += len(s)
                if held > 2_500_000:  # 20 MB of hashes
                    yield counted(seen)
                    seen, held = {}, 0
        if held:
            yield counted(seen)

    def counted(seen):
        v = np.sort(np.concatenate(list(seen.values())))
        edge = np.flatnonzero(np.r_[True, v[1:] != v[:-1]])
        n = np.diff(np.r_[edge, len(v)])
        v, n = v[edge[n >= 3]], n[n >= 3]
        return pa.RecordBatch.from_arrays([pa.array(v.view(np.int64)), pa.array(n.astype(np.int64))], names=["s", "n"])

    top = rows.select("text").mapInArrow(run, "s long, n long").groupBy("s").agg(F.sum("n").alias("n")).where("n >= 6").orderBy(F.desc("n"), "s").limit(HEAVY)
    return np.sort(np.asarray(top.select("s").toArrow().column("s")).astype(np.int64).view(_U))


def _compose(comp: DataFrame, more: DataFrame) -> DataFrame:
    """comp(node, root) with roots replaced by their roots in more(node, root), where they have one."""
    up = more.select(F.col("node").alias("root"), F.col("root").alias("_up"))
    return comp.join(up, "root", "left").select("node", F.coalesce("_up", "root").alias("root"))


def _describe(percent: int, heavy: np.ndarray):
    def run(batches):
        for b in trimmed(batches):
            for at in range(0, b.num_rows, 1000):
                part = b.slice(at, 1000)
                sets = shingle_sets(part.column("text").to_pylist())
                sigs = [_signatures(s, heavy, percent) for s in sets]
                digests = [_digest(s) for s in sets]
                yield pa.RecordBatch.from_arrays(
                    [
                        part.column("doc_id"), part.column("th"), pa.array([len(s) for s in sets], pa.int64()), pa.array([d[0] for d in digests], pa.int64()),
                        pa.array([d[1] for d in digests], pa.int64()),
                        pa.ListArray.from_arrays(pa.array(np.cumsum([0] + [len(s) for s in sigs]), pa.int32()), pa.array(np.concatenate(sigs).view(np.int64))),
                    ],
                    names=["doc_id", "th", "n", "d1", "d2", "sigs"],
                )

    return run


def _unit(percent: int):
    """Members of a unit, each with the least node that it is joined to there, verified on the sets."""

    def run(batches):
        for t, edges in _runs(batches, "block", "unit"):
            lengths = np.asarray(pc.binary_length(t.column("text")))
            for part in _by_size(edges, lengths, 1 << 22):
                rows = t.slice(part[0], part[-1] - part[0])
                sets = shingle_sets(rows.column("text").to_pylist())
                ids = np.asarray(rows.column("node"))
                sizes = np.array([len(s) for s in sets])
                packed = [point_of(s) for s in sets]
                root, first = ids.copy(), np.ones(len(ids), bool)
                for lo, hi in zip(part[:-1], part[1:]):
                    lo, hi = lo - part[0], hi - part[0]
                    if hi - lo == 1:
                        continue
                    mine = lo + np.unique(ids[lo:hi], return_index=True)[1]  # an id may stand on rows with one text
                    first[lo:hi] = False
                    first[mine] = True
                    if len(mine) == 1:
                        continue
                    group = np.arange(len(mine))  # members go by node: the first of a group is the least
                    tree = CountTree(Points([packed[i] for i in mine], sizes[mine]).counts, sizes[mine], percent)
                    _forest(tree, group, lambda a, b: _links(sets[mine[a]], sets[mine[b]], percent))
                    root[mine] = ids[mine][group]
                split = pc.greater(rows.column("m"), BLOCK)
                out = pa.table({"node": ids, "root": root, "block": rows.column("block"), "split": split, "n": sizes, "point": pa.array(packed, pa.binary())})
                yield from out.filter(pa.array(first)).to_batches()

    return run


def _search(percent: int, everything: bool):
    """In each family: pairs of nodes whose finest bound lets them link, (f, ra, rb, a, b, like).

    A forest of them that joins all groups that any such pairs join, or every pair of two groups.
    """

    def run(batches):
        for t, edges in _runs(batches, "f"):
            out: list[tuple] = []
            f, ids, roots, n = (np.asarray(t.column(c)) for c in ("f", "node", "root", "n"))
            for lo, hi in zip(edges[:-1], edges[1:]):
                root, size = roots[lo:hi], n[lo:hi]
                if (root == root[0]).all():
                    continue
                points = Points(t.column("point").slice(lo, hi - lo).to_pylist(), size)
                tree = CountTree(points.counts, size, percent)

                def may(a: int, b: int) -> bool:
                    return (100 + percent) * points.overlap(a, b) >= percent * int(size[a] + size[b])

                group = np.unique(root, return_inverse=True)[1]
                if everything:
                    found = ((a, b, x) for i, j, like in tree.pairs() for a, b, x in zip(i.tolist(), j.tolist(), like.tolist()) if group[a] != group[b] and may(a, b))
                else:
                    found = _forest(tree, group, may)
                for a, b, x in found:
                    a, b = (a, b) if root[a] < root[b] else (b, a)
                    out.append((f[lo], root[a], root[b], ids[lo + a], ids[lo + b], x))
                    if len(out) == 10_000:
                        yield _found(out)
                        out = []
            if out:
                yield _found(out)

    return run


_FOUND = "f long, ra long, rb long, a long, b long, like double"


def _found(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64()] * 5 + [pa.float64()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=[x.split()[0] for x in _FOUND.split(", ")])


def _families(shared: DataFrame, comp: DataFrame, cut) -> DataFrame:
    """(f, node, root), distinct: the searches of the last round, about BLOCK members each.

    Signatures whose members are in different groups go by their least group, in
    parts by a hash of the signature: those of texts that are alike meet in one family, so
    that a point moves once for all of them. A signature with more than BLOCK members
    is dealt in units, and two units are a family, but for two units of its largest group.
    """
    tagged = shared.join(comp, "node")
    h, g = (F.sum(F.xxhash64(F.lit(seed), "node").cast("decimal(38,0)")) for seed in (1, 2))
    mixed = tagged.groupBy("sig").agg(F.min("root").alias("a"), F.max("root").alias("z"), F.count("*").alias("m"), h.alias("h"), g.alias("g")).where("a <> z")
    # of signatures with the same members one is enough
    some = cut(mixed.groupBy("m", "h", "g").agg(F.min(F.struct("sig", "a")).alias("x")).select("x.sig", "x.a", "m"), "open")
    parts = some.where(F.col("m") <= BLOCK).groupBy("a").agg(F.ceil(F.sum("m") / BLOCK).alias("parts"))
    small = some.where(F.col("m") <= BLOCK).join(parts, "a").select("sig", F.xxhash64("a", F.pmod(F.xxhash64("sig"), F.col("parts"))).alias("f"))
    out = tagged.join(small, "sig").select("f", "node", "root")
    hot = some.where(F.col("m") > BLOCK).select("sig", "m")
    if hot.take(1):
        held = cut(tagged.join(hot, "sig"), "hot")
        top = held.groupBy("sig", "m", "root").agg(F.count("*").alias("n")).groupBy("sig", "m").agg(F.max(F.struct("n", "root")).alias("x"))
        half = BLOCK // 2
        top = top.select("sig", F.col("x.root").alias("most"), F.ceil(F.col("x.n") / half).alias("lu"), F.ceil((F.col("m") - F.col("x.n")) / half).alias("ou"))
        one = F.sequence(F.lit(0), F.col("ou") - 1)
        mine = F.pmod(F.xxhash64("node"), F.col("ou"))
        of_most = F.transform(one, lambda i: F.xxhash64("sig", F.lit("most"), i, F.pmod(F.xxhash64("node"), F.col("lu"))))
        of_rest = F.concat(
            F.transform(one, lambda j: F.xxhash64("sig", F.lit("rest"), F.least(mine, j), F.greatest(mine, j))),
            F.transform(F.sequence(F.lit(0), F.col("lu") - 1), lambda j: F.xxhash64("sig", F.lit("most"), mine, j)),
        )
        out = out.unionByName(held.drop("m").join(top, "sig").select(F.explode(F.when(F.col("root") == F.col("most"), of_most).otherwise(of_rest)).alias("f"), "node", "root"))
    return out.distinct()


def near_documents(docs: DataFrame, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of docs; links are exact at percent / 100 Jaccard.

    1. Each text gives its set of shingles. Texts with equal sets are one node.
    2. Blocks: two sets that link share one of their first n - ceil(0.8 n) + 1 shingles
       in any common order; shingles that many documents hold come last in it. A tree
       over all documents would have to search nearly all leaves, as unlike texts of a
       length have like counts; so each block is a tree of its own.
    3. First round: each node that shares a signature goes to one block, by its least
       one; blocks of any size are dealt in units of about BLOCK members, and the
       groups of a block's units meet through one member each. In a unit a tree over
       count vectors is joined with itself: it bounds overlaps by summed minima, survivors
       are verified on their sets, and pairs already joined are passed over: a group of m
       copies costs about m checks, not m squared.
    4. Last round: only signatures whose members are still in different groups, taken
       together in families. A family's tree, with a finer bound behind it, gives a forest
       of pairs that may link, at most one fewer than members; the most alike pair of two
       groups is verified. Where all groups of a forest's edges are then joined, so is all
       that the family could join. Of other families all pairs of groups still apart are
       verified. Nothing is capped: in the end each pair that links has been joined or verified.

    Shingles are compared as 64-bit hashes, equal sets as 128-bit hashes. A null text
    is an empty one and links with nothing, nor do rows with a null doc_id (their
    component is null). Repeated rows are one node. No other column is read.
    """
    written: list[DataFrame] = []  # tables that only the way to the result needs

    def held(df: DataFrame, name: str) -> DataFrame:
        written.append(cut(df, name))
        release(docs.sparkSession)  # texts and points move several times: one move's files needn't lie beside the next one's
        return written[-1]

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(docs).alias("text"))
    rows = rows.withColumn("th", F.xxhash64("text"))
    heavy = _heavy_shingles(rows, percent)
    sets = cut(rows.mapInArrow(_describe(percent, heavy), "doc_id long, th long, n long, d1 long, d2 long, sigs array<long>"), "sets")
    some = sets.where("n > 0 and doc_id is not null")
    nodes = some.groupBy("d1", "d2").agg(F.min("doc_id").alias("node"), F.first("sigs").alias("sigs"))
    pairs = nodes.select("node", F.explode("sigs").alias("sig"))
    shared = held(pairs.withColumn("_n", F.count("*").over(Window.partitionBy("sig"))).where("_n > 1").drop("_n"), "shared")
    named = held(some.groupBy("d1", "d2").agg(F.min(F.struct("doc_id", "th")).alias("x"), F.count("*").alias("copies")).select("d1", "d2", F.col("x.doc_id").alias("node"), "x.th", "copies"), "named")
    all_rows = cut(sets.select("doc_id", "n", "d1", "d2"), "rows")
    discard(sets)  # nothing reads the signatures of sets that share none
    first = shared.groupBy("node").agg(F.min("sig").alias("block"))
    size = first.groupBy("block").agg(F.count("*").alias("m"))
    dealt = first.join(size, "block").withColumn("unit", F.pmod(F.xxhash64("node"), F.ceil(F.col("m") / BLOCK)).cast("int"))

    # texts of the nodes that share a signature, once: all that follows reads these. An id may stand on rows
    # with other texts too: the text's own hash tells the node's
    candidates = dealt.join(named.select("node", "th"), "node").join(rows.withColumnRenamed("doc_id", "node"), ["node", "th"])
    texts = held(candidates.select("node", "block", "unit", "m", "text"), "texts")
    once = texts.dropDuplicates(["node"]).select("node", "text")

    def meet(members: DataFrame, name: str) -> DataFrame:
        by_unit = members.select("block", "unit", "m", "node", "text").repartition("block", "unit").sortWithinPartitions("block", "unit")
        return held(by_unit.mapInArrow(_unit(percent), "node long, root long, block long, split boolean, n long, point binary"), name)

    met = meet(texts, "units")
    points = met.select("node", "n", "point")
    # every node is in one unit, so roots of roots are groups
    comp = met.select("node", "root")
    hubs = met.where("split and node = root").select("block", "node")
    n_hubs = hubs.count()
    while n_hubs:  # blocks in more than one unit: one member of each group meets the others
        size = hubs.groupBy("block").agg(F.count("*").alias("m"))
        again = hubs.join(size, "block").withColumn("unit", F.pmod(F.xxhash64("node"), F.ceil(F.col("m") / BLOCK)).cast("int"))
        met = meet(again.join(once, "node"), "hubs")
        comp = held(_compose(comp, met.select("node", "root")), "groups")
        hubs = met.where("split and node = root").select("block", "node")
        was, n_hubs = n_hubs, hubs.count()
        if n_hubs >= was:
            break

    def verify(batches):
        for batch in trimmed(batches):
            for at in range(0, batch.num_rows, 500):
                p = batch.slice(at, 500)
                sa, sb = (shingle_sets(p.column(c).to_pylist()) for c in ("ta", "tb"))
                ok = [_links(x, y, percent) for x, y in zip(sa, sb)]
                yield p.select(["ra", "rb"]).filter(pa.array(ok, pa.bool_()))

    def verified(pairs: DataFrame, name: str) -> DataFrame:
        """(ra, rb) of the pairs (ra, rb, a, b) that do link."""
        both = pairs.join(once.withColumnsRenamed({"node": "a", "text": "ta"}), "a").join(once.withColumnsRenamed({"node": "b", "text": "tb"}), "b")
        return held(both.select("ra", "rb", "ta", "tb").mapInArrow(verify, "ra long, rb long"), name)

    def joined(comp: DataFrame, linked: DataFrame) -> DataFrame:
        return held(_compose(comp, components(linked.select(F.col("ra").alias("a"), F.col("rb").alias("b")))), "groups")

    def searched(families: DataFrame, everything: bool, name: str) -> DataFrame:
        with_points = families.join(points, "node").select("f", "node", "root", "n", "point")
        return held(with_points.repartition("f").sortWithinPartitions("f").mapInArrow(_search(percent, everything), _FOUND), name)

    families = held(_families(shared, comp, held), "families")
    discard(shared)
    maybe = searched(families, False, "maybe")
    best = held(maybe.groupBy("ra", "rb").agg(F.max(F.struct("like", "a", "b")).alias("x")).select("ra", "rb", "x.a", "x.b"), "best")
    comp = joined(comp, verified(best, "linked"))
    now = comp.select(F.col("node").alias("ra"), F.col("root").alias("_na")), comp.select(F.col("node").alias("rb"), F.col("root").alias("_nb"))
    unsettled = maybe.select("f", "ra", "rb").join(now[0], "ra").join(now[1], "rb").where("_na <> _nb").select("f").distinct()
    if unsettled.take(1):
        # edges name the groups' roots of now: those of before may be roots no more
        left = families.join(unsettled, "f", "left_semi").drop("root").join(comp, "node")
        rest = searched(left, True, "rest").select("ra", "rb", "a", "b").distinct().join(best.select("a", "b"), ["a", "b"], "left_anti")
        linked = verified(rest, "linked")
        if linked.take(1):
            comp = joined(comp, linked)
    # only rows that copies or links concern are looked up, from a table of its own: a text with very many copies is a hot key of the rows alone
    groups = named.join(comp, "node", "left").where("copies > 1 or root <> node").select(F.col("d1").alias("_d1"), F.col("d2").alias("_d2"), F.coalesce("root", "node").alias("_c"))
    groups = cut(groups, "classes")
    discard(*written)
    out = all_rows.select("doc_id", "n", "d1", "d2").join(groups, (F.col("d1") == F.col("_d1")) & (F.col("d2") == F.col("_d2")) & (F.col("n") > 0), "left")
    return out.select(
        "doc_id", F.col("n").alias("n_shingles"),
        F.when(F.col("doc_id").isNotNull(), F.when(F.col("n") > 0, F.coalesce("_c", "doc_id")).otherwise(F.col("doc_id"))).alias("component_id"),
    )


def one_of_each(docs: DataFrame, percent: int = 80) -> DataFrame:
    """docs without near copies: of each group the row with the smallest doc_id stays.

    Rows that link with nothing stay, null ids and empty texts among them; of rows
    that repeat a doc_id one stays.
    """
    kept = near_documents(docs, percent).where("doc_id = component_id").select("doc_id").distinct()
    known = docs.where(F.col("doc_id").isNotNull()).join(kept.withColumn("doc_id", F.col("doc_id").cast(docs.schema["doc_id"].dataType)), "doc_id", "left_semi")
    return known.dropDuplicates(["doc_id"]).unionByName(docs.where(F.col("doc_id").isNull())).select(*quoted(docs.columns))
