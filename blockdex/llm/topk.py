"""Exact top-k inner products by a dual search of cover trees.

Rows go to the cell of the nearest of a bounded number of pivots, cells are cut into blocks of bounded size,
and each block is indexed by a cover tree: a node of level l holds points within BASE^l of its
centre, which is one of its points; its children's centres are more than BASE^(l-1) apart and
each child's points lie within BASE^(l-1) of its centre.  Levels without a branch are left out, and points that
no child holds (too many heads would be needed, or too few points share one) lie in a bucket with the parent's centre.
Queries are indexed the same way.  For a query node Q and a data node R no inner
product exceeds  q.r + rho_Q |r| + rho_R |q| + rho_Q rho_R  (q, r the centres, rho the covering radii),
so the pair is cut off when that is below the worst k-th score among Q's queries.  The same bound
leaves out whole pairs of blocks, once each query block was searched in its most promising data block.
"""

from __future__ import annotations

import heapq
import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise

DATA_BLOCK, QUERY_BLOCK, LEAF = 8192, 2048, 256
#: Scale between levels, heads tried on a level, and points a child holds at least.
BASE, HEADS, LEAST_OWN = 2.0, 64, 32
#: Cells are fitted on so many rows at most, chosen by hash; every row is placed.
MOST_PIVOTS = 256


@dataclass
class CoverTree:
    """Flat tree.  points are distinct vectors in tree order; node i covers points
    lo[i]:hi[i] within radius[i] of points[centre[i]]; its children are kids[i]."""

    points: np.ndarray
    ids: list[np.ndarray]
    centre: np.ndarray
    radius: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    kids: list[np.ndarray]

    def __post_init__(self):
        self.norm = np.sqrt((self.points**2).sum(1))


def build(ids: np.ndarray, vectors: np.ndarray, leaf: int = LEAF) -> CoverTree:
    """Tree over the distinct rows of ``vectors``; rows with equal vectors share a point."""
    points, back = np.unique(vectors, axis=0, return_inverse=True)
    back = back.ravel()
    order = np.lexsort((ids, back))
    owned = np.split(ids[order], np.cumsum(np.bincount(back, minlength=len(points)))[:-1])
    centre, radius, lo, hi, kids, placed = [], [], [], [], [], []

    def grow(own: np.ndarray, c: int) -> int:
        me = len(centre)
        d = np.sqrt(np.maximum(((points[own] - points[c]) ** 2).sum(1), 0))
        r = float(d.max())
        for x, v in ((centre, c), (radius, r), (lo, len(placed)), (hi, 0), (kids, [])):
            x.append(v)
        if len(own) <= leaf or r == 0:
            placed.extend(own.tolist())
        else:
            reach = BASE ** (np.ceil(np.log(r) / np.log(BASE)) - 1)
            heads, near, which = [c], d.copy(), np.zeros(len(own), np.int64)
            while near.max() > reach and len(heads) < HEADS:
                far = int(near.argmax())
                e = np.sqrt(np.maximum(((points[own] - points[own[far]]) ** 2).sum(1), 0))
                which[e < near] = len(heads)
                near = np.minimum(near, e)
                heads.append(int(own[far]))
            held = near <= reach
            held &= np.bincount(which[held], minlength=len(heads))[which] >= LEAST_OWN
            for h in np.unique(which[held]).tolist():
                kids[me].append(grow(own[held & (which == h)], heads[h]))
            if not held.all():
                bucket = len(centre)
                kids[me].append(bucket)
                for x, v in ((centre, c), (radius, float(d[~held].max())), (lo, len(placed)), (hi, 0), (kids, [])):
                    x.append(v)
                placed.extend(own[~held].tolist())
                hi[bucket] = len(placed)
        hi[me] = len(placed)
        return me

    if len(points):
        start = int(((points - points.mean(0)) ** 2).sum(1).argmin())
        grow(np.arange(len(points)), start)
    place = np.asarray(placed, np.int64)
    at = np.empty(len(points), np.int64)
    at[place] = np.arange(len(points))
    return CoverTree(points[place], [owned[i] for i in placed], at[np.asarray(centre, np.int64)] if centre else place, np.asarray(radius), np.asarray(lo), np.asarray(hi), [np.asarray(x, np.int64) for x in kids])


def search(queries: CoverTree, data: CoverTree, k: int, floors: np.ndarray | None = None) -> tuple[list[int], list[int], list[float], list[float]]:
    """(query ids, data ids, scores): each query's k best in ``data`` but its own id, ties to smaller ids;
    and the k-th score of each query row.  ``floors`` are such scores found elsewhere: what is below them is not wanted."""
    nq = len(queries.points)
    # a row for each id of a query point, so that its own id is left out before the best are cut, however often it is repeated
    row_ids = np.concatenate(queries.ids)
    row_point = np.repeat(np.arange(nq), [len(x) for x in queries.ids])
    row_lo = np.searchsorted(row_point, np.arange(nq + 1))
    best_s = np.full((len(row_ids), k), -np.inf)
    best_i = np.full((len(row_ids), k), -1, np.int64)
    floor = np.full(len(row_ids), -np.inf) if floors is None else floors

    def worst(a: int, b: int) -> np.ndarray:
        return np.maximum(best_s[a:b, -1], floor[a:b])

    # of equal data vectors, k of each id and 2 k in all: without any one id the k least are left
    flat_ids = [x[np.append(np.ones(min(k, len(x)), bool), x[k:] != x[:-k])][: 2 * k] for x in data.ids]
    width = np.array([len(x) for x in flat_ids])
    dim = max(queries.points.shape[1], data.points.shape[1])
    qp = np.pad(queries.points, ((0, 0), (0, dim - queries.points.shape[1])))
    dp = np.pad(data.points, ((0, 0), (0, dim - data.points.shape[1])))

    def bounds(q: int, nodes: np.ndarray) -> np.ndarray:
        c, rho = data.centre[nodes], data.radius[nodes]
        qc = queries.centre[q]
        rq = queries.radius[q]
        return dp[c] @ qp[qc] + rq * data.norm[c] + rho * queries.norm[qc] + rq * rho + 1e-6

    def base(q: int, nodes: np.ndarray) -> None:
        """Points of a query leaf against data nodes, the most promising first."""
        a, b = int(row_lo[queries.lo[q]]), int(row_lo[queries.hi[q]])
        for i in range(a, b, LEAF):
            base_rows(q, nodes, i, min(b, i + LEAF))

    def base_rows(q: int, nodes: np.ndarray, a: int, b: int) -> None:
        heap = [(-u, int(n)) for u, n in zip(bounds(q, nodes), nodes, strict=True)]
        heapq.heapify(heap)
        while heap:
            u, n = heapq.heappop(heap)
            if -u < worst(a, b).min():
                return
            if len(data.kids[n]):
                for v, m in zip(bounds(q, data.kids[n]), data.kids[n], strict=True):
                    heapq.heappush(heap, (-v, int(m)))
                continue
            x, y = int(data.lo[n]), int(data.hi[n])
            ids = np.concatenate(flat_ids[x:y])
            s = np.repeat(qp[row_point[a:b]] @ dp[x:y].T, width[x:y], axis=1)
            r, c = np.nonzero((s >= worst(a, b)[:, None]) & (row_ids[a:b, None] != ids))
            if not len(r):
                continue
            rows = np.unique(r)
            old_r = np.repeat(rows, k)
            all_r, all_s, all_i = np.concatenate([old_r, r]), np.concatenate([best_s[a + rows].ravel(), s[r, c]]), np.concatenate([best_i[a + rows].ravel(), ids[c]])
            order = np.lexsort((all_i, -all_s, all_r))
            first = np.searchsorted(all_r[order], rows)
            pick = order[(first[:, None] + np.arange(k)).ravel()]
            best_s[a + rows], best_i[a + rows] = all_s[pick].reshape(-1, k), all_i[pick].reshape(-1, k)

    def visit(q: int, nodes: np.ndarray) -> None:
        if not len(queries.kids[q]):
            base(q, nodes)
            return
        # open data nodes wider than this query node, and cut off what can't matter
        while len(nodes):
            nodes = nodes[bounds(q, nodes) >= worst(int(row_lo[queries.lo[q]]), int(row_lo[queries.hi[q]])).min()]
            wide = np.array([len(data.kids[n]) > 0 and data.radius[n] > queries.radius[q] for n in nodes], bool)
            if not wide.any():
                break
            nodes = np.concatenate([nodes[~wide], *[data.kids[n] for n in nodes[wide]]])
        for kid in queries.kids[q] if len(nodes) else ():
            visit(int(kid), nodes)

    visit(0, np.array([0]))
    found = np.isfinite(best_s)
    return np.repeat(row_ids, found.sum(1)).tolist(), best_i[found].tolist(), best_s[found].tolist(), best_s[:, -1].tolist()


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(id, v) of rows whose vector has only finite components, and at least one."""
    v = F.col(vector_col).cast("array<double>")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return vectors.select(F.col(id_col).cast("bigint").alias("id"), v.alias("v")).filter(F.col("id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & finite)


def _matrix(vectors: list[list[float]], scale: float | None, dim: int = 0) -> np.ndarray:
    dim = max([dim, *map(len, vectors)])
    x = np.array([r + [0.0] * (dim - len(r)) for r in vectors], float).reshape(len(vectors), dim)
    return x if scale is None else np.floor(scale * x)


def _placed(rows: DataFrame, size: int, scale: float | None) -> tuple[DataFrame, int]:
    """(id, v, block) with blocks of about ``size`` rows of one cell, and the number of blocks.

    Cells larger than a block are dealt by row, so neither a crowded cell nor an id or a vector that many rows repeat fills one block."""
    n = rows.count()
    pivots = rows.orderBy(F.xxhash64("id", "v")).select("v").limit(max(1, min(MOST_PIVOTS, -(-n // size)))).collect()
    centres = _matrix([r["v"] for r in pivots], scale)

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = _matrix(b.column("v").to_pylist(), scale, centres.shape[1])
            c = np.pad(centres, ((0, 0), (0, x.shape[1] - centres.shape[1])))
            cell = ((c**2).sum(1) - 2 * x @ c.T).argmin(1) if len(x) else np.zeros(0, int)
            yield pa.record_batch([b.column("id"), b.column("v"), pa.array(cell, pa.int32())], names=["id", "v", "cell"])

    celled = materialise(rows.mapInArrow(nearest, "id bigint, v array<double>, cell int").withColumn("row", F.monotonically_increasing_id()), "cells")
    counts = {r["cell"]: r["count"] for r in celled.groupBy("cell").count().collect()}
    blocks = [-(-counts.get(c, 0) // size) for c in range(max(1, len(pivots)))]
    first = np.cumsum([0, *blocks])
    at = lambda values: F.element_at(F.array(*(F.lit(int(v)) for v in values)), F.col("cell") + 1)
    block = at(first[:-1]) + F.pmod(F.xxhash64("row"), at([max(1, b) for b in blocks])).cast("int")
    return celled.select("id", "v", block.cast("int").alias("block")), int(first[-1])


def _trees(rows: DataFrame, scale: float | None) -> DataFrame:
    """(block, tree, centre, radius): each block's serialised tree and the ball around all of it."""

    def run(key: tuple, t: pa.Table) -> pa.Table:
        tree = build(t.column("id").to_numpy(), _matrix(t.column("v").to_pylist(), scale))
        return pa.table({"block": pa.array([key[0].as_py()], pa.int32()), "tree": pa.array([pickle.dumps(tree, 5)], pa.binary()), "centre": pa.array([tree.points[tree.centre[0]].tolist()], pa.list_(pa.float64())), "radius": pa.array([tree.radius[0]], pa.float64())})

    return materialise(rows.groupBy("block").applyInArrow(run, "block int, tree binary, centre array<double>, radius double"), "trees")


def _dot(a: str, b: str):
    """Inner product; the shorter vector ends in zeros."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.coalesce(x * y, F.lit(0.0))), F.lit(0.0), lambda s, x: s + x)


def top_k(data: DataFrame, queries: DataFrame, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", scale: float | None = 64.0, data_block: int = DATA_BLOCK, query_block: int = QUERY_BLOCK) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k best inner products, ties to smaller ids.

    With ``scale`` components become floor(scale * x).  Rows with the query's own id are
    no candidates.  Vectors that are null, empty, or hold a null or non-finite component
    take no part; shorter vectors are filled with zeros.  Of rows that repeat an id and a
    vector, each is a candidate.  An empty table gives an empty result.

    Each pair of a query block and a data block costs a row with their balls; those whose bound reaches the query
    block's worst k-th score in its first data block are searched, a task of bounded size that gives at most k rows a query."""
    (d, nd), (q, nq) = _placed(usable(data, id_col, vector_col), data_block, scale), _placed(usable(queries, id_col, vector_col).distinct(), query_block, scale)
    dt, qt = _trees(d, scale), _trees(q, scale)
    numbers = lambda n: F.explode(F.sequence(F.lit(0), F.lit(max(n, 1) - 1)))
    left = dt.select("block", "centre", "radius", numbers(nq).alias("qblock"))
    right = qt.select(F.col("block").alias("qblock"), F.col("centre").alias("qcentre"), F.col("radius").alias("qradius"), numbers(nd).alias("block"))
    norm = lambda c: F.sqrt(_dot(c, c))
    dot = _dot("centre", "qcentre")
    bound = dot + F.col("qradius") * norm("centre") + F.col("radius") * norm("qcentre") + F.col("radius") * F.col("qradius")
    # the bound is rounded up by more than the sums can lose
    slack = 1e-6 + 1e-9 * (norm("centre") + F.col("radius")) * (norm("qcentre") + F.col("qradius"))
    pairs = materialise(left.join(right, ["block", "qblock"]).select("block", "qblock", dot.alias("dot"), (bound + slack).alias("bound")), "pairs")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for block, t, u, f in zip(*(b.column(c) for c in ("qblock", "tree", "qtree", "floors")), strict=True):
                floors = np.array(f.as_py(), float) if f.is_valid else None
                found = search(pickle.loads(u.as_py()), pickle.loads(t.as_py()), k, floors)
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.float64())
                yield pa.record_batch([pa.array([block.as_py()], pa.int32()), *(pa.array([v], pa.list_(t)) for v, t in zip(found, kinds, strict=True))], names=["qblock", "query_id", "vec_id", "score", "floors"])

    def searched(asked: DataFrame) -> DataFrame:
        """``asked`` (block, qblock, floors) with what the two trees give."""
        both = asked.join(qt.select(F.col("block").alias("qblock"), F.col("tree").alias("qtree")), "qblock").join(dt.select("block", "tree"), "block")
        return both.select("qblock", "tree", "qtree", "floors").mapInArrow(run, "qblock int, query_id array<bigint>, vec_id array<bigint>, score array<double>, floors array<double>")

    home = pairs.groupBy("qblock").agg(F.max(F.struct("dot", "block"))["block"].alias("block"))
    first = materialise(searched(home.withColumn("floors", F.lit(None).cast("array<double>"))), "first")
    known = home.withColumnRenamed("block", "home").join(first.select("qblock", "floors"), "qblock")
    rest = pairs.join(known, "qblock").filter((F.col("block") != F.col("home")) & (F.col("bound") >= F.array_min("floors")))
    every = first.unionByName(searched(rest.select("block", "qblock", "floors")))
    found = every.select(F.explode(F.arrays_zip("query_id", "vec_id", "score")).alias("x")).select("x.query_id", "x.vec_id", "x.score")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.select("*", F.row_number().over(order).alias("rank")).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", F.col("score").cast("bigint" if scale is not None else "double").alias("score"))
