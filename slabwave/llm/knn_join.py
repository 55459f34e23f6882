"""Exact top-k search by a Voronoi join: pivots, bounds from summaries, and replication where the bounds demand it."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from math import isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from slabwave.llm.common import Scratch, ids_are_keys, sized_partitions

PIVOTS, MOST_PIVOTS = 48, 8192  # by default the root of the number of vectors, between these
QUERY_BLOCK = 1024
DATA_BLOCK = 65_536


def integer_vectors(vectors: DataFrame, id_col: str, vec_col: str, scale: int = 256) -> DataFrame:
    """(id long, v array<long>): floor(scale * x) of each component as double; rows with a null or non-finite component, or no id, take no part.

    Of rows that repeat an id the one with the least vector stays. A component
    whose floor does not fit in 64 bits is an error.
    """
    v = F.col(vec_col)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    whole = lambda x: F.when(F.abs(x.cast("double") * float(scale)) < 2.0**63, F.floor(x.cast("double") * float(scale)).cast("long")).otherwise(F.raise_error(F.lit("a component does not fit in 64 bits")).cast("long"))
    rows = vectors.where(F.col(id_col).isNotNull() & v.isNotNull()).where(fine).select(F.col(id_col).cast("long").alias("id"), F.transform(v, whole).alias("v"))
    return rows if ids_are_keys(rows, "id") else rows.groupBy("id").agg(F.min("v").alias("v"))


@dataclass
class Cells:
    """Pivots by dimension. By cell, of its queries: how far each is along the pivot (lo to hi, in pivots) and how far off that line (off) at most, the group, and the least score of a neighbour."""

    pivots: dict[int, np.ndarray]
    lo: dict[tuple[int, int], float]
    hi: dict[tuple[int, int], float]
    off: dict[tuple[int, int], float]
    least: dict[tuple[int, int], float]
    group: dict[tuple[int, int], int]
    blocks: dict[int, int]

    def of(self, dim: int) -> np.ndarray:
        return self.pivots.get(dim, np.zeros((1, dim)))

    def nearest(self, x: np.ndarray) -> np.ndarray:
        """The cell of each row: its nearest pivot's number."""
        p = self.of(x.shape[1])
        return ((x * x).sum(1)[:, None] - 2 * (x @ p.T) + (p * p).sum(1)[None, :]).argmin(1)

    def along(self, x: np.ndarray, cell: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(share of the pivot, distance from the line through it) of each row."""
        c = self.of(x.shape[1])[cell]
        size = (c * c).sum(1)
        share = np.divide((x * c).sum(1), size, out=np.zeros(len(x)), where=size > 0)
        return share, np.sqrt(((x - share[:, None] * c) ** 2).sum(1))

    def bounds(self, x: np.ndarray) -> tuple[list[int], np.ndarray, np.ndarray]:
        """(cells, low, high): between which numbers the inner products of each row with all queries of each cell lie.

        A query is share * pivot + rest, the rest square to the pivot; so is x.
        The product is that of the shares plus that of the rests, of which the
        latter is at most the product of their lengths.
        """
        dim = x.shape[1]
        used = sorted(i for d, i in self.off if d == dim)
        c = self.of(dim)[used]
        size = (c * c).sum(1)
        dot = x @ c.T
        inner = np.divide(dot * dot, size[None, :], out=np.zeros_like(dot), where=size[None, :] > 0)
        rest = np.sqrt(np.maximum((x * x).sum(1)[:, None] - inner, 0)) * np.array([self.off[dim, i] for i in used])[None, :]
        a, b = (dot * np.array([t[dim, i] for i in used])[None, :] for t in (self.lo, self.hi))
        slack = 1e-9 * (np.abs(a) + np.abs(b) + rest) + 1e-6
        return used, np.minimum(a, b) - rest - slack, np.maximum(a, b) + rest + slack


def _by_dim(b: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, matrix of int64) of the rows of each dimension."""
    col = b.column(1)
    size = np.diff(col.offsets.to_numpy())
    flat = col.flatten().to_numpy()
    start = np.cumsum(size) - size
    ids = b.column(0).to_numpy()
    for dim in np.unique(size).tolist():
        rows = np.flatnonzero(size == dim)
        yield ids[rows], flat[(start[rows][:, None] + np.arange(dim)[None, :])].reshape(len(rows), dim)


def _table(names: list[str], kinds: list, rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [()] * len(names)
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=names)


def _grouped(count: dict[tuple[int, int], int], cells: Cells, most: int) -> tuple[dict[tuple[int, int], int], dict[int, int]]:
    """Cells of one dimension with near pivots in one group, up to ``most`` queries; a larger cell is a group of several blocks."""
    group: dict[tuple[int, int], int] = {}
    blocks: dict[int, int] = {}
    left = sorted(count, key=lambda c: (-count[c], c))
    while left:
        first = left.pop(0)
        g, n = len(blocks), count[first]
        group[first] = g
        p = cells.of(first[0])
        for c in sorted((c for c in left if c[0] == first[0]), key=lambda c: ((p[c[1]] - p[first[1]]) ** 2).sum()):
            if n + count[c] <= most:
                group[c] = g
                n += count[c]
                left.remove(c)
        blocks[g] = -(-n // most)
    return group, blocks


def exact(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Inner products of the rows of two integer matrices, exactly."""
    if not a.size or not b.size:
        return np.zeros((len(a), len(b)), np.int64)
    bound = float(np.abs(a.astype(float)).max()) * float(np.abs(b.astype(float)).max()) * a.shape[1]
    if bound < 2**52:
        return (a.astype(float) @ b.astype(float).T).astype(np.int64)
    if bound < 2**62:
        return a @ b.T
    out = a.astype(object) @ b.astype(object).T
    if out.size and max(abs(int(out.max())), abs(int(out.min()))) >= 2**63:
        raise OverflowError("an inner product does not fit in 64 bits")
    return out.astype(np.int64)


def top_k(score: np.ndarray, own: np.ndarray, k: int) -> list[np.ndarray]:
    """For each row the columns of its k greatest scores, ties to earlier columns; columns where ``own`` is set are left out."""
    out = []
    for s, o in zip(score, own, strict=True):
        at = np.flatnonzero(~o)
        s = s[at]
        if len(s) > k:
            edge = np.partition(s, len(s) - k)[len(s) - k]
            over = np.flatnonzero(s > edge)
            keep = np.concatenate([over, np.flatnonzero(s == edge)[: k - len(over)]])
        else:
            keep = np.arange(len(s))
        out.append(at[keep[np.lexsort((keep, -s[keep]))]])
    return out


def cells_of(rows: DataFrame, every: int, k: int, pivots: int | None, query_block: int) -> Cells:
    """Pivots, cells of queries, their groups and bounds, from three small aggregates over (id, v) rows."""
    spark = rows.sparkSession
    if pivots is None:
        pivots = min(MOST_PIVOTS, max(PIVOTS, isqrt(rows.count())))
    chosen = rows.orderBy(F.xxhash64("id"), "id").limit(pivots).collect()
    by_dim: dict[int, list] = {}
    for r in chosen:
        by_dim.setdefault(len(r["v"]), []).append(r["v"])
    cells = Cells({d: np.unique(np.array(v, float), axis=0) for d, v in by_dim.items()}, {}, {}, {}, {}, {}, {})
    bare = spark.sparkContext.broadcast(cells)

    def summarise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for _, x in _by_dim(b):
                x = x.astype(float)
                cell = bare.value.nearest(x)
                share, off = bare.value.along(x, cell)
                out += [(x.shape[1], int(c), float(share[cell == c].min()), float(share[cell == c].max()), float(off[cell == c].max()), int((cell == c).sum())) for c in np.unique(cell)]
            yield _table(["dim", "cell", "lo", "hi", "off", "n"], [pa.int32(), pa.int32(), *[pa.float64()] * 3, pa.int64()], out)

    query = rows.where(F.col("id") % every == 0)
    found = query.mapInArrow(summarise, "dim int, cell int, lo double, hi double, off double, n long").groupBy("dim", "cell").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.max("off").alias("off"), F.sum("n").alias("n")).collect()
    cells.lo, cells.hi = ({(r["dim"], r["cell"]): r[c] for r in found} for c in ("lo", "hi"))
    cells.off = {(r["dim"], r["cell"]): r["off"] * (1 + 1e-9) + 1e-9 for r in found}
    cells.group, cells.blocks = _grouped({(r["dim"], r["cell"]): r["n"] for r in found}, cells, query_block)
    with_bounds = spark.sparkContext.broadcast(cells)

    def lower(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[tuple[int, int], np.ndarray] = {}
        for b in batches:
            for _, x in _by_dim(b):
                used, low, _ = with_bounds.value.bounds(x.astype(float))
                for j, i in enumerate(used):
                    best[x.shape[1], i] = np.sort(np.append(best.get((x.shape[1], i), np.zeros(0)), low[:, j]))[-(k + 1) :]
        yield _table(["dim", "cell", "low"], [pa.int32(), pa.int32(), pa.float64()], [(d, i, float(y)) for (d, i), v in best.items() for y in v])

    w = Window.partitionBy("dim", "cell").orderBy(F.col("low").desc())
    lows = rows.mapInArrow(lower, "dim int, cell int, low double").withColumn("r", F.row_number().over(w)).where(F.col("r") <= k + 1)
    for r in lows.groupBy("dim", "cell").agg(F.min("low").alias("low"), F.count(F.lit(1)).alias("n")).collect():
        cells.least[r["dim"], r["cell"]] = r["low"] if r["n"] == k + 1 else float("-inf")
    return cells


def wanted_by(x: np.ndarray, c: Cells) -> dict[int, np.ndarray]:
    """Group: which rows of ``x`` may be neighbours of a query of one of its cells."""
    used, _, high = c.bounds(x.astype(float))
    out: dict[int, np.ndarray] = {}
    for j, i in enumerate(used):
        g = c.group[x.shape[1], i]
        out[g] = out.get(g, False) | (high[:, j] >= c.least.get((x.shape[1], i), float("-inf")))
    return out


def replication(vectors: DataFrame, every: int = 50, k: int = 5, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 256, pivots: int | None = None, query_block: int = QUERY_BLOCK) -> DataFrame:
    """(grp, blocks, wanted, total): how many data rows each group of cells needs of all of its dimension; what the bounds spare."""
    rows = Scratch(vectors.sparkSession).table(integer_vectors(vectors, id_col, vec_col, scale), "vectors")
    ready = vectors.sparkSession.sparkContext.broadcast(cells_of(rows, every, k, pivots, query_block))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [(g, ready.value.blocks[g], int(np.sum(need)), len(x)) for _, x in _by_dim(b) for g, need in wanted_by(x, ready.value).items()]
            yield _table(["grp", "blocks", "wanted", "total"], [pa.int32(), pa.int32(), pa.int64(), pa.int64()], out)

    return rows.mapInArrow(run, "grp int, blocks int, wanted long, total long").groupBy("grp", "blocks").agg(F.sum("wanted").alias("wanted"), F.sum("total").alias("total"))


def knn_join(vectors: DataFrame, every: int = 50, k: int = 5, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 256, pivots: int | None = None, query_block: int = QUERY_BLOCK, data_block: int = DATA_BLOCK) -> DataFrame:
    """(query_id, rank, id, score): the k greatest inner products of each row whose id is divisible by ``every`` with all other rows.

    Ties go to smaller ids. Some rows, those with the least hashed ids, are
    pivots (as many as the root of the number of rows, 48 to 8,192, unless
    given), and each query belongs to its nearest. What a cell's queries have
    in common, how far they go along the pivot and how far off it, bounds their
    products with any x from both sides (Cells.bounds()). The (k+1)-th greatest
    of the lower bounds over all data (one x may be the query) is what a
    neighbour of the cell has at least, and x goes only to the groups of cells
    whose upper bound reaches it. Groups hold cells of near pivots, about
    ``query_block`` queries; their data are dealt into blocks by a hash of ids,
    so equal vectors spread, and block results meet in one top-k. Pivots and
    bounds are all that is broadcast: their size depends on ``pivots`` and on
    the number of different dimensions alone. Vectors of different dimensions
    have no inner product; those of none score 0. A score that does not fit in
    64 bits is an error. Null or non-finite vectors, empty tables and lone
    vectors give no rows.
    """
    spark, s = vectors.sparkSession, Scratch(vectors.sparkSession)
    rows = s.table(integer_vectors(vectors, id_col, vec_col, scale), "vectors")
    cells = cells_of(rows, every, k, pivots, query_block)
    ready = spark.sparkContext.broadcast(cells)
    parts = sized_partitions(spark)
    total = sum(cells.blocks.values())
    deal = max(1, -(-rows.count() // data_block), parts // max(1, total))

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = ready.value
        for b in batches:
            out = []
            for ids, x in _by_dim(b):
                dim = x.shape[1]
                block = (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64) % deal
                wanted = wanted_by(x, c)
                for g, need in wanted.items():
                    for d in np.unique(block[need]).tolist():
                        at = np.flatnonzero(need & (block == d))
                        data = (dim, False, ids[at].astype("<i8").tobytes(), np.ascontiguousarray(x[at]).astype("<i8").tobytes())
                        out += [(g, q, d, *data) for q in range(c.blocks[g])]
                asks = np.flatnonzero(ids % every == 0)
                if len(asks):
                    cell = c.nearest(x[asks].astype(float))
                    g = np.array([c.group[dim, int(i)] for i in cell])
                    q = (ids[asks].astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F) >> np.uint64(33)).astype(np.int64) % np.array([c.blocks[i] for i in g.tolist()])
                    for u, v in sorted(set(zip(g.tolist(), q.tolist(), strict=True))):
                        at = asks[(g == u) & (q == v)]
                        data = (dim, True, ids[at].astype("<i8").tobytes(), np.ascontiguousarray(x[at]).astype("<i8").tobytes())
                        out += [(u, v, d, *data) for d in range(deal)]
            yield _table(["g", "q", "d", "dim", "asks", "ids", "v"], [pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.bool_(), pa.binary(), pa.binary()], out)

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def answer(asks: list, data: list) -> pa.RecordBatch:
            out: list[tuple] = []
            if asks and data:
                qi, qv = (np.concatenate(x) for x in zip(*asks, strict=True))
                di, dv = (np.concatenate(x) for x in zip(*data, strict=True))
                o = np.argsort(di, kind="stable")
                di, dv = di[o], dv[o]
                for lo in range(0, len(qi), 128):
                    sc = exact(qv[lo : lo + 128], dv)
                    for q, y, at in zip(qi[lo : lo + 128].tolist(), sc, top_k(sc, qi[lo : lo + 128, None] == di[None, :], k), strict=True):
                        out += [(q, int(di[x]), int(y[x])) for x in at.tolist()]
            return _table(["query_id", "id", "score"], [pa.int64()] * 3, out)

        key, asks, data = None, [], []
        for b in batches:
            for g, q, d, dim, is_q, ids, v in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if key != (g, q, d):
                    if key is not None:
                        yield answer(asks, data)
                    key, asks, data = (g, q, d), [], []
                ids = np.frombuffer(ids, "<i8")
                (asks if is_q else data).append((ids, np.frombuffer(v, "<i8").reshape(len(ids), dim)))
        if key is not None:
            yield answer(asks, data)

    sent = rows.mapInArrow(route, "g int, q int, d int, dim int, asks boolean, ids binary, v binary")
    near = sent.repartition(parts, "g", "q", "d").sortWithinPartitions("g", "q", "d").mapInArrow(solve, "query_id long, id long, score long")
    near = s.table(near, "near")
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("id"))
    ranked = near.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", F.col("id").alias(id_col), "score")
