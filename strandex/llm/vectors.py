"""Exact top-k search (Voronoi join) and near-duplicate search (int8 tiles) over embeddings."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import cut
from .common import components


def finite(vec) -> F.Column:
    """True where a vector is there, has components, and none is null or not finite."""
    return F.coalesce(
        (F.size(vec) > 0) & F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf"))), F.lit(False)
    )


def _matrix(col: pa.Array, kind=np.float64) -> np.ndarray:
    """Rows of a list column of one length."""
    col = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
    return np.asarray(col.flatten(), kind).reshape(len(col), -1)


# --- exact top-k ---------------------------------------------------------------------------


def _dot(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact integer products: in floating point where 2^53 can't be reached, else in whole numbers."""
    most = float(np.abs(a).max(initial=0)) * float(np.abs(b).max(initial=0)) * a.shape[1]
    if most < 2**52:
        return (a.astype(np.float64) @ b.astype(np.float64).T).astype(np.int64)
    return a.astype(np.int64) @ b.astype(np.int64).T


def _best(score: np.ndarray, ids: np.ndarray, k: int) -> Iterator[tuple[int, int]]:
    """(row, column) of the k best of each row, ties to smaller ids."""
    for i, s in enumerate(score):
        j = np.arange(len(s))
        if len(s) > k:
            j = np.flatnonzero(s >= np.partition(s, len(s) - k)[len(s) - k])
        for c in j[np.lexsort((ids[j], -s[j]))][:k]:
            yield i, int(c)


def top_k(
    queries: DataFrame, data: DataFrame, k: int = 5, pivots: int = 64, block: int = 4096, fit_rows: int = 4096, sample_seed: int = 3, lengths: int = 8
) -> DataFrame:
    """query_id, rank, vec_id, score: the k largest inner products of each query with the rows of data, itself left out.

    Both sides have vec_id and vec (array<long>). Largest inner product is nearest
    neighbour once each data vector gets one more component, sqrt(M^2 - |v|^2), M the
    largest norm, and each query a zero. Then a Voronoi join: pivots are picked from
    fit_rows rows (they steer only the pruning); every row goes to its nearest pivot's
    cell; one small summary a cell (its rows, radius, the k + 1 ids nearest to its
    pivot) bounds the k-th distance of every query of a query cell; a data row is
    copied to just those query cells whose bound it can meet, cells being taken together
    in groups of about `block` queries; data cells are taken together in groups of about
    2 * block rows, and queries are copied to just those that hold a cell that theirs can
    meet. Each unit of a query group and a data group is solved by itself and units are merged by
    rank. Hot cells are dealt to many units by a hash of the id. Distances are floating
    point and are compared with slack; scores are whole numbers. Cells are for the
    `lengths` most frequent lengths of vectors.

    Rows with null ids or vectors are left out; repeated rows each count; with fewer
    than k candidates all are returned; vectors of unlike length never meet.
    """
    spark = data.sparkSession
    q = queries.select(F.col("vec_id").cast("long").alias("vec_id"), "vec", F.size("vec").alias("dim")).where("vec_id is not null and vec is not null")
    d = data.select(F.col("vec_id").cast("long").alias("vec_id"), "vec", F.size("vec").alias("dim")).where("vec_id is not null and vec is not null")
    # a few lengths, the most frequent, are searched by cells; queries of others meet the data of their length in units
    common = [r["dim"] for r in q.groupBy("dim").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "dim").limit(lengths + 1).collect()]
    out = None
    for dim in common[:lengths]:
        part = _top_k_dim(q.where(F.col("dim") == dim).drop("dim"), d.where(F.col("dim") == dim).drop("dim"), k, pivots, block, fit_rows, sample_seed)
        out = part if out is None else out.unionByName(part)
    if len(common) > lengths:
        other = ~F.col("dim").isin(common[:lengths])
        part = _top_k_rest(q.where(other), d.where(other), k, block)
        out = part if out is None else out.unionByName(part)
    if out is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    return out


def _top_k_rest(q: DataFrame, d: DataFrame, k: int, block: int) -> DataFrame:
    """Each length is one cell whose bound is met by all; its queries and rows are dealt in units, and a unit of either meets each of the other."""
    of_q = q.groupBy("dim").agg(F.ceil(F.count("*") / block).cast("int").alias("q_parts"))
    of_d = d.groupBy("dim").agg(F.ceil(F.count("*") / (2 * block)).cast("int").alias("d_parts"))
    parts = cut(of_q.join(of_d, "dim"), "lengths")
    mine = F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int")
    left = q.join(parts, "dim").withColumn("parts", F.col("q_parts")).select(F.col("dim").alias("g"), mine.alias("part"), F.explode(F.sequence(F.lit(0), F.col("d_parts") - 1)).alias("unit"), "vec_id", "vec")
    right = d.join(parts, "dim").withColumn("parts", F.col("d_parts")).select(F.col("dim").alias("g"), F.explode(F.sequence(F.lit(0), F.col("q_parts") - 1)).alias("part"), mine.alias("unit"), "vec_id", "vec")
    return _solved(left, right, k)


def _top_k_dim(q: DataFrame, d: DataFrame, k: int, pivots: int, block: int, fit_rows: int, seed: int) -> DataFrame:
    spark = d.sparkSession
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    norm2 = F.aggregate("vec", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    big = d.agg(F.max(norm2)).first()[0]
    if big is None:
        return empty
    big = float(big)
    # bounded by fit_rows; picks pivots, never results
    fit = d.orderBy(F.xxhash64(F.lit(seed), "vec_id"), "vec_id").limit(fit_rows).select("vec").toArrow()
    base = np.unique(_matrix(fit.column("vec")), axis=0)
    base = np.column_stack([base, np.sqrt(np.maximum(0, big - (base**2).sum(1)))])
    rng = np.random.default_rng(seed)
    # spread pivots over the sample: each next one is the farthest of a few draws
    chosen = [int(rng.integers(len(base)))]
    near = ((base - base[chosen[0]]) ** 2).sum(1)
    while len(chosen) < min(pivots, len(base)):
        draws = rng.integers(len(base), size=4)
        chosen.append(int(draws[near[draws].argmax()]))
        near = np.minimum(near, ((base - base[chosen[-1]]) ** 2).sum(1))
    piv = base[sorted(set(chosen))]
    slack = 1e-6 * (math.sqrt(big) + 1)

    def far(v: np.ndarray, is_query: bool) -> np.ndarray:
        w = np.column_stack([v, np.zeros(len(v)) if is_query else np.sqrt(np.maximum(0, big - (v**2).sum(1)))])
        sq = (w**2).sum(1)[:, None] + (piv**2).sum(1)[None] - 2 * w @ piv.T
        return np.sqrt(np.maximum(sq, 0))

    def assign(is_query: bool):
        def run(batches):
            for b in batches:
                dist = far(_matrix(b.column("vec")), is_query)
                cell = dist.argmin(1)
                yield pa.RecordBatch.from_arrays(
                    [b.column("vec_id"), b.column("vec"), pa.array(cell.astype(np.int32)), pa.array(dist[np.arange(len(cell)), cell])],
                    names=["vec_id", "vec", "cell", "dist"],
                )

        return run

    shape = "vec_id long, vec array<long>, cell int, dist double"
    qs, ds = q.mapInArrow(assign(True), shape), d.mapInArrow(assign(False), shape)
    # summaries: of a cell its rows, radius and, of the k + 1 ids nearest to its pivot, the nearest row
    q_cells = {r["cell"]: (r["u"], r["n"]) for r in qs.groupBy("cell").agg(F.max("dist").alias("u"), F.count("*").alias("n")).collect()}

    def summed(frames):
        """At the end of a task: one row for each cell and near id."""
        near, of = None, {}
        for x in frames:
            for c, u, n in x.groupby("cell").dist.agg(["max", "size"]).itertuples():
                was = of.get(c, (0.0, 0))
                of[c] = (max(was[0], u), was[1] + n)
            x = x.groupby(["cell", "vec_id"], as_index=False).dist.min()
            near = x if near is None else pd.concat([near, x]).groupby(["cell", "vec_id"], as_index=False).dist.min()
            near = near.sort_values("dist").groupby("cell").head(k + 1)
        if near is not None:
            first = ~near.duplicated("cell")
            near["u"] = [of[c][0] for c in near.cell]
            near["n"] = [of[c][1] if f else 0 for c, f in zip(near.cell, first)]
            yield near[["cell", "vec_id", "dist", "u", "n"]]

    summary = cut(ds.select("cell", "vec_id", "dist").mapInPandas(summed, "cell int, vec_id long, dist double, u double, n long"), "cells")
    d_cells = {r["cell"]: (r["u"], r["n"]) for r in summary.groupBy("cell").agg(F.max("u").alias("u"), F.sum("n").alias("n")).collect()}
    nearest = Window.partitionBy("cell").orderBy("dist", "vec_id")
    near = summary.groupBy("cell", "vec_id").agg(F.min("dist").alias("dist")).withColumn("_r", F.row_number().over(nearest)).where(F.col("_r") <= k + 1)
    near = [(r["cell"], r["vec_id"], r["dist"]) for r in near.collect()]  # pivots * (k + 1) rows at most
    between = np.sqrt(np.maximum(0, (piv**2).sum(1)[:, None] + (piv**2).sum(1)[None] - 2 * piv @ piv.T))
    # no query of cell g is farther from its k-th neighbour than theta[g]: of k + 1 ids, k at least aren't the query's own
    theta = {}
    for g, (u, _) in q_cells.items():
        theta[g], ids = math.inf, set()
        for x, i in sorted((u + between[g, c] + x, i) for c, i, x in near):
            ids.add(i)
            if len(ids) == k + 1:
                theta[g] = x + slack
                break
    if not theta:
        return empty
    # cells in a chain of near neighbours, cut into groups: a row is copied to a group once, whichever of its cells it can matter to
    q_of, q_sizes = _grouped({c: n for c, (_, n) in q_cells.items()}, between, block)
    d_of, d_sizes = _grouped({c: n for c, (_, n) in d_cells.items()}, between, 2 * block)
    cells = np.array(sorted(q_of), int)
    radius, bound = np.array([q_cells[c][0] for c in cells]), np.array([theta[c] for c in cells])
    member = np.zeros((len(cells), len(q_sizes)), bool)
    member[np.arange(len(cells)), [q_of[c] for c in cells]] = True
    parts = [max(1, -(-n // block)) for n in q_sizes]  # a hot cell's queries in blocks
    units = [max(1, -(-n // (2 * block))) for n in d_sizes]  # a hot cell's rows in units
    first_unit = np.concatenate([[0], np.cumsum(units)])
    # data groups that hold a cell any of whose rows can be near enough to a query group's cell
    meets = np.zeros((len(q_sizes), len(d_sizes)), bool)
    for g in q_of:
        for c, (u, _) in d_cells.items():
            if between[g, c] - q_cells[g][0] - u <= theta[g] + slack:
                meets[q_of[g], d_of[c]] = True
    reached = [np.concatenate([np.arange(first_unit[h], first_unit[h + 1]) for h in np.flatnonzero(row)] or [np.zeros(0, np.int64)]) for row in meets]

    def spread(ids: np.ndarray, over: np.ndarray) -> np.ndarray:
        return (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64) % over

    def dealt(b, row, *columns):
        for i in range(0, len(row), 20_000):
            r = pa.array(row[i : i + 20_000])
            yield pa.RecordBatch.from_arrays(
                [pa.array(x[i : i + 20_000].astype(np.int32)) for x in columns] + [b.column("vec_id").take(r), b.column("vec").take(r)], names=["g", "part", "unit", "vec_id", "vec"])

    def copies(batches):
        """A data row to the query groups that it can be a neighbour in."""
        of = np.zeros(len(piv), int)
        of[list(d_of)] = list(d_of.values())
        for b in batches:
            dist = far(_matrix(b.column("vec")), False)
            near = dist[:, cells] - radius[None] <= bound[None] + slack
            h = of[dist.argmin(1)]
            unit = first_unit[h] + spread(np.asarray(b.column("vec_id")), np.array(units)[h])
            row, g = np.nonzero(near @ member)
            again = np.array(parts)[g]
            row, g = np.repeat(row, again), np.repeat(g, again)
            part = np.concatenate([np.arange(n) for n in again]) if len(again) else again
            yield from dealt(b, row, g, part, unit[row])

    def placed(batches):
        """A query to the units of data that its group can reach."""
        of = np.zeros(len(piv), int)
        of[list(q_of)] = list(q_of.values())
        for b in batches:
            g = of[np.asarray(b.column("cell"))]
            part = spread(np.asarray(b.column("vec_id")), 1 << 20) % np.array(parts)[g]
            row = np.repeat(np.arange(len(g)), [len(reached[x]) for x in g])
            unit = np.concatenate([reached[x] for x in g]) if len(g) else g
            yield from dealt(b, row, g[row], part[row], unit)

    shape = "g int, part int, unit int, vec_id long, vec array<long>"
    return _solved(qs.select("vec_id", "vec", "cell").mapInArrow(placed, shape), d.mapInArrow(copies, shape), k)


def _grouped(sizes: dict[int, int], between: np.ndarray, most: int) -> tuple[dict[int, int], list[int]]:
    """Group of each cell and the groups' sizes: a chain of near cells, cut where a group would pass `most`."""
    chain, rest = [], set(sizes)
    while rest:
        at = min(rest, key=lambda c: (between[chain[-1], c] if chain else 0, c))
        chain.append(at)
        rest.discard(at)
    group_of, totals = {}, []
    for c in chain:
        if not totals or totals[-1] + sizes[c] > most:
            totals.append(0)
        group_of[c] = len(totals) - 1
        totals[-1] += sizes[c]
    return group_of, totals


def _solved(query_side: DataFrame, data_side: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, score: units (g, part, unit) solved one by one, then merged by rank."""

    def solve(_, left, right):
        empty_rows = pd.DataFrame({"query_id": np.zeros(0, np.int64), "vec_id": np.zeros(0, np.int64), "score": np.zeros(0, np.int64)})
        if not len(left) or not len(right):
            return empty_rows
        a, b = np.stack(left.vec.to_numpy()), np.stack(right.vec.to_numpy())
        qi, di = left.vec_id.to_numpy(), right.vec_id.to_numpy()
        rows = []
        for i in range(0, len(a), 512):
            s = _dot(a[i : i + 512], b)
            s[qi[i : i + 512, None] == di[None]] = np.iinfo(np.int64).min
            rows += [(int(qi[i + r]), int(di[c]), int(s[r, c])) for r, c in _best(s, di, k) if s[r, c] != np.iinfo(np.int64).min]
        return pd.DataFrame(rows, columns=["query_id", "vec_id", "score"]) if rows else empty_rows

    key = ["g", "part", "unit"]
    found = query_side.groupBy(*key).cogroup(data_side.groupBy(*key)).applyInPandas(solve, "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank.cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


# --- near duplicates -----------------------------------------------------------------------


def quantise(unit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """int8 codes, scale and error norm of each unit vector: |v - scale * code| <= error, rounding included."""
    scale = np.abs(unit).max(1) / 127
    code = np.rint(unit / scale[:, None])
    error = np.sqrt(((unit - scale[:, None] * code) ** 2).sum(1)) + 1e-12
    return code.astype(np.int8), scale, error


def near_links(vectors: DataFrame, threshold: float = 0.95, tile: int = 6144) -> DataFrame:
    """vec_id, n_links, component_id, kept for each row of vectors (vec_id, embedding).

    Links: cosine in double precision at or above threshold. Equal vectors are taken
    together first (they link with each other by the same test, cosine 1). Distinct
    vectors are dealt to tiles; each pair of tiles is one task. There, int8 products
    bound each cosine: |u.v - s_u s_v (cu.cv)| <= e_u + e_v + e_u e_v for unit
    vectors and their quantisation errors e. Only pairs whose bound reaches the
    threshold are computed again in full precision. A task returns, for each vector
    with a link, its links in that task and one edge of a spanning forest, never
    pairs; so groups of any size cost rows in proportion to their members.

    The number of tiles grows with the data, and work with its square, as all rows are
    compared with all others; rows between tasks are (tiles + 1) x vectors.

    Vectors that are null, empty, zero, or hold null or non-finite components link
    with nothing. Vectors of unlike length don't meet. Rows with a null id come back
    with null component and not kept; repeated rows (same id) are one vector each,
    copies of each other. Columns other than these two aren't read.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").alias("v"))
    good = finite(F.col("v")) & F.exists("v", lambda x: x.cast("double") != 0) & F.col("vec_id").isNotNull()
    # components travel in the type that they came in: of floats, half the bytes of doubles
    item = vectors.schema["embedding"].dataType.elementType.simpleString()
    kind = item if item in ("float", "double") else "double"
    usable = rows.where(good).select("vec_id", F.transform("v", lambda x: x.cast(kind)).alias("v"))
    usable = usable.withColumn("h", F.struct(F.xxhash64("v").alias("a"), F.xxhash64(F.lit(1), "v").alias("b")))
    # copies meet before the shuffle; a class is its smallest id, with its number of rows
    classes = cut(usable.groupBy("h").agg(F.min("vec_id").alias("node"), F.count("*").alias("m"), F.first("v").alias("v")), "vectors")
    n = classes.count()
    tiles = max(1, -(-n // tile))
    dealt = classes.select(
        "node", "m", F.size("v").alias("dim"), "v", F.pmod(F.xxhash64("node"), F.lit(tiles)).cast("int").alias("t")
    )
    # tile t meets tile u in task (min, max)
    placed = dealt.withColumn("u", F.explode(F.sequence(F.lit(0), F.lit(tiles - 1)))).select(
        "node", "m", "v", "t", F.least("t", "u").alias("i"), F.greatest("t", "u").alias("j"), "dim"
    )

    def solve(key, frame):
        return _tile_pair(frame, key[1].as_py(), key[2].as_py(), threshold)

    found = placed.groupBy("dim", "i", "j").applyInArrow(solve, "node long, links long, root long")
    found = cut(found, "tiles")
    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    comp = components(found.select(F.col("node").alias("a"), F.col("root").alias("b")))
    state = (
        classes.select("h", "node", "m").join(links, "node", "left")
        .join(comp.withColumnRenamed("root", "_root"), "node", "left")
        .select("h", (F.col("m") - 1 + F.coalesce("links", F.lit(0))).alias("n"), F.coalesce("_root", "node").alias("c"))
        .where((F.col("n") > 0) | (F.col("c") != F.col("node")))
    )
    # written: the join is between two shuffles, and Spark splits the partition of a vector that very many rows hold
    state = cut(state, "classes")
    h = F.when(good, F.struct(
        F.xxhash64(F.transform("v", lambda x: x.cast(kind))).alias("a"), F.xxhash64(F.lit(1), F.transform("v", lambda x: x.cast(kind))).alias("b")))
    out = rows.select("vec_id", h.alias("h")).join(state, "h", "left")
    component = F.coalesce("c", "vec_id")
    return out.select(
        "vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"),
        F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"),
    )


def _tile_pair(frame: pa.Table, i: int, j: int, threshold: float) -> pa.Table:
    node, m, t = (np.asarray(frame.column(c)) for c in ("node", "m", "t"))
    v = _matrix(frame.column("v"))
    v = v / np.abs(v).max(1)[:, None]  # no overflow or underflow of squares
    unit = v / np.sqrt((v * v).sum(1))[:, None]
    code, scale, error = quantise(unit)
    code = code.astype(np.float32)  # products of int8 codes are exact in float32 up to 1000 components
    exact32 = code.shape[1] * 127 * 127 < 2**24
    code = code if exact32 else code.astype(np.float64)
    left, right = np.flatnonzero(t == i), np.flatnonzero(t == j)
    links = np.zeros(len(node), np.int64)
    group = np.arange(len(node))  # each row's local group, by its first row

    step = 512
    for at in range(0, len(left), step):
        a = left[at : at + step]
        b = right[at:] if i == j else right
        if not len(b):
            continue
        # lowest int8 product that can reach the threshold, with slack for float32 division
        need = (threshold - (error[a][:, None].max() + error[b].max() * (1 + error[a].max()))) / (scale[a].max() * scale[b].max())
        dots = code[a] @ code[b].T
        r, c = np.nonzero(dots >= need - 1)
        if not len(r):
            continue
        x, y = a[r], b[c]
        low = scale[x] * scale[y] * dots[r, c] + error[x] + error[y] + error[x] * error[y]
        may = (low >= threshold - 1e-9) & (x != y)
        x, y = x[may], y[may]
        for k in range(0, len(x), 1 << 16):
            p, q = x[k : k + (1 << 16)], y[k : k + (1 << 16)]
            hit = np.einsum("ij,ij->i", unit[p], unit[q]) >= threshold
            p, q = p[hit], q[hit]
            if i == j:  # each pair once: within the first block both orders are seen
                once = p < q
                inside = np.isin(q, a, assume_unique=False)
                keep = once | ~inside
                p, q = p[keep], q[keep]
            np.add.at(links, p, m[q])
            np.add.at(links, q, m[p])
            while (apart := group[p] != group[q]).any():
                p, q = p[apart], q[apart]
                np.minimum.at(group, np.maximum(group[p], group[q]), np.minimum(group[p], group[q]))
                while (up := group[group]).tobytes() != group.tobytes():
                    group = up
    hit = np.flatnonzero(links)
    # the smallest id of a local group stands for it
    roots = group[hit]
    least: dict[int, int] = {}
    for x, r in zip(hit.tolist(), roots.tolist()):
        least[r] = min(least.get(r, int(node[x])), int(node[x]))
    return pa.table({"node": pa.array(node[hit], pa.int64()), "links": pa.array(links[hit], pa.int64()), "root": pa.array([least[r] for r in roots.tolist()], pa.int64())})
