"""Embedding near-dedup: spherical k-means cells, blocked cosine products, one kept per group.

Equal vectors count once.  Cells are made in two levels: about sqrt(k) regions, fitted on
the driver from a bounded sample, and within each region its cells, fitted on the
executors from about 16 vectors a cell; their number k follows the number of vectors,
so cells keep their size.  A vector's home is the nearest cell of its nearest region; it
visits every cell that can hold a vector near it, where it is compared with the cell's
residents.  A region's vectors are on its side of the plane midway between its
centroid and any other region's, and so are a cell's within its region; a vector whose
angle to such a plane is wider than the threshold's has no near vector behind it.  So
every near pair meets, at any number of cells: of its two homes it meets in the later one
only.  Groups are connected components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import components, written
from .simhash import forest

BLOCK = 2048


def unit_rows(column: pa.Array, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """(vectors of length 1, usable): a null, another length, a null or non-finite entry and length 0 aren't usable."""
    out, ok = np.zeros((len(column), dim), np.float32), np.zeros(len(column), bool)
    if not len(column):
        return out, ok
    off = column.offsets.to_numpy().astype(np.int64)
    flat = column.values.cast(pa.float32()).to_numpy(zero_copy_only=False)
    at = np.flatnonzero((np.diff(off) == dim) & column.is_valid().to_numpy(zero_copy_only=False))
    if len(at) and dim:
        v = flat[off[at][:, None] + np.arange(dim)].astype(np.float64)
        length = np.sqrt((v * v).sum(axis=1))
        good = np.isfinite(length) & (length > 0)
        out[at[good]], ok[at[good]] = (v[good] / length[good, None]).astype(np.float32), True
    return out, ok


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 12, seed: int = 5) -> np.ndarray:
    """k unit centroids; an empty cell takes the vector that is worst served."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        best, score = nearest(x, c, 1)
        total = np.zeros_like(c, dtype=np.float64)
        np.add.at(total, best[:, 0], x)
        length = np.linalg.norm(total, axis=1)
        empty = np.flatnonzero(length < 1e-9)
        c = (total / np.maximum(length, 1e-9)[:, None]).astype(np.float32)
        c[empty] = x[np.argsort(score[:, 0], kind="stable")[: len(empty)]]
    return c


def nearest(x: np.ndarray, c: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The n nearest centroids of each row, nearest first (ties by number), and the first one's cosine."""
    n = min(n, len(c))
    out, top = np.zeros((len(x), n), np.int32), np.zeros((len(x), 1), np.float32)
    for a in range(0, len(x), BLOCK):
        s = x[a : a + BLOCK] @ c.T
        order = np.argsort(-s, axis=1, kind="stable")[:, :n]
        out[a : a + BLOCK] = order
        top[a : a + BLOCK, 0] = np.take_along_axis(s, order[:, :1], 1)[:, 0]
    return out, top


class Cells:
    """Regions and their cells: region r has the cells ptr[r] .. ptr[r + 1] - 1."""

    def __init__(self, regions: np.ndarray, cells: list[np.ndarray]):
        self.regions, self.cells = regions, cells
        self.ptr = np.r_[0, np.cumsum([len(c) for c in cells])]

    def visits(self, x: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, cell, whether it is the row's home): the home, and the later cells that can hold a vector with a cosine of `least` or more."""
        sine = np.sqrt(max(0.0, 1 - (least - 1e-6) ** 2)) if least > 0 else np.inf
        region, reached = reach(x, self.regions, sine)
        home = np.zeros(len(x), np.int64)
        rows, cells = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for r in np.flatnonzero(reached.any(axis=0)):
            at = np.flatnonzero(reached[:, r])
            first, near = reach(x[at], self.cells[r], sine)
            own = region[at] == r
            home[at[own]] = self.ptr[r] + first[own]
            row, cell = np.nonzero(near)
            rows.append(at[row])
            cells.append(self.ptr[r] + cell)
        row, cell = np.concatenate(rows), np.concatenate(cells)
        late = cell >= home[row]
        row, cell = row[late], cell[late]
        return row, cell.astype(np.int32), cell == home[row]


def reach(x: np.ndarray, c: np.ndarray, sine: float) -> tuple[np.ndarray, np.ndarray]:
    """The nearest centroid of each row, and whether a near vector may be at each one; the slack is wider than the rounding of float32."""
    s = x @ c.T
    home = s.argmax(axis=1)
    square = (c * c).sum(axis=1)
    apart = np.sqrt(np.maximum(square[home][:, None] + square - 2 * (c[home] @ c.T), 0) + 4e-6)
    return home, s[np.arange(len(x)), home][:, None] - s <= sine * apart + 1e-5


def _blocks(batch: pa.RecordBatch, dim: int, step: int) -> Iterator[tuple[pa.Array, np.ndarray]]:
    """The usable vectors of (vec_id, v) rows, `step` at a time."""
    x, ok = unit_rows(batch.column(1), dim)
    ids, x = batch.column(0).filter(pa.array(ok)), x[ok]
    for a in range(0, len(x), step):
        yield ids.slice(a, step), x[a : a + step]


def _vectors(x: np.ndarray) -> pa.Array:
    return pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float32()))


def _regions_of(regions: np.ndarray):
    """(region, v) of each vector."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, x in _blocks(batch, regions.shape[1], BLOCK):
                yield pa.RecordBatch.from_arrays([pa.array(nearest(x, regions, 1)[0][:, 0]), _vectors(x)], ["region", "v"])

    return run


def _cells_within(dim: int, share: float, cell_size: int):
    """The cells of one region from its share of the vectors."""

    def run(table: pa.Table) -> pa.Table:
        region = table.column("region")[0].as_py()
        x = table.column("v").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)
        x = x[np.lexsort(x.T)]  # rows come in any order
        c = spherical_kmeans(x, min(len(x), max(1, -(-len(x) // max(1, round(share * cell_size))))))
        return pa.table({"region": pa.array([region] * len(c), pa.int32()), "v": _vectors(c)})

    return run


def _assign(cells: Cells, least: float):
    dim = cells.regions.shape[1]
    step = max(1, min(BLOCK, (1 << 23) // max(len(cells.regions), max(map(len, cells.cells)))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for ids, x in _blocks(batch, dim, step):
                row, cell, home = cells.visits(x, least)
                for b in range(0, len(row), 4 * BLOCK):
                    r = row[b : b + 4 * BLOCK]
                    yield pa.RecordBatch.from_arrays([pa.array(cell[b : b + 4 * BLOCK]), ids.take(pa.array(r)), pa.array(home[b : b + 4 * BLOCK]), _vectors(x[r])], ["cell", "vec_id", "home", "v"])

    return run


def near_edges(ids: np.ndarray, x: np.ndarray, other_ids: np.ndarray, other: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of one vector on each side with a cosine of `least` or more, thinned to a forest."""
    us, vs, held = [], [], 0
    for a in range(0, len(x), BLOCK):
        for b in range(0, len(other), BLOCK):
            i, j = np.nonzero(x[a : a + BLOCK] @ other[b : b + BLOCK].T >= least)
            u, v = ids[a + i], other_ids[b + j]
            ok = u != v
            us.append(u[ok])
            vs.append(v[ok])
            held += int(ok.sum())
            if held > 1 << 20:
                u, v = forest(np.concatenate(us), np.concatenate(vs))
                us, vs, held = [u], [v], len(u)
    none = np.zeros(0, np.int64)
    return forest(np.concatenate(us), np.concatenate(vs)) if us else (none, none)


def _compare(dim: int, least: float):
    """Rows come by cell, residents first, so that only a cell's residents are held."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, own_ids, own = -1, np.zeros(0, np.int64), np.zeros((0, dim), np.float32)
        for batch in batches:
            cell, home = batch.column(0).to_numpy(), batch.column(2).to_numpy(zero_copy_only=False)
            ids, x = batch.column(1).to_numpy(zero_copy_only=False), batch.column(3).flatten().to_numpy().reshape(-1, dim)
            cut = np.flatnonzero(np.r_[True, (cell[1:] != cell[:-1]) | (home[1:] != home[:-1])])
            for a, b in zip(cut, np.r_[cut[1:], len(cell)]):
                if cell[a] != at:
                    at, own_ids, own = cell[a], own_ids[:0], own[:0]
                if home[a]:
                    own_ids, own = np.concatenate([own_ids, ids[a:b]]), np.concatenate([own, x[a:b]])
                u, v = near_edges(ids[a:b], x[a:b], own_ids, own, least)
                if len(u):
                    yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])

    return run


def fit(vectors: DataFrame, dim: int, n: int, cell_size: int, sample: int, most_centroid_bytes: int) -> Cells | None:
    """Regions and cells of n vectors (vec_id, v); None without a usable vector."""
    k = max(1, -(-n // cell_size))
    if k * dim * 4 > most_centroid_bytes:
        raise ValueError(f"{k} centroids of {dim} numbers pass {most_centroid_bytes} bytes; raise cell_size")
    some = vectors.where(F.size("v") == dim)
    first = int(np.ceil(np.sqrt(k)))
    took = some.orderBy(F.xxhash64("vec_id"), "vec_id").limit(max(sample, 16 * first)).toArrow().column("v").combine_chunks()
    x, ok = unit_rows(took if isinstance(took, pa.Array) else took.chunk(0), dim)
    x = x[ok]
    if not len(x):
        return None
    regions = spherical_kmeans(x, min(first, len(x)))
    share = min(1.0, max(sample, 16 * k) / n)
    drawn = some.where(F.pmod(F.xxhash64(F.lit(11), "vec_id"), F.lit(1 << 30)) < int(share * (1 << 30)))
    cells = drawn.mapInArrow(_regions_of(regions), "region int, v array<float>").groupBy("region").applyInArrow(_cells_within(dim, share, cell_size), "region int, v array<float>").toArrow()
    of = cells.column("region").to_numpy()
    c = cells.column("v").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)
    order = np.lexsort((*c.T, of))
    of, c = of[order], c[order]
    # a region of which no vector was drawn is one cell
    return Cells(regions, [c[of == r] if (of == r).any() else regions[r : r + 1] for r in range(len(regions))])


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", least: float = 0.95, cell_size: int = 1500, sample: int = 20000, most_centroid_bytes: int = 256 << 20) -> DataFrame:
    """(vec_id, group_id, keep): every id with its group's least id; that one is kept.

    A vector that is null, of another length than the most frequent one, of length zero
    or not finite is alone in its group.  Rows that repeat an id are one vector if
    any of them is near another; rows of null id are left out.  An empty table gives no rows.
    """
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<float>").alias("v")).where("vec_id IS NOT NULL")
    all_ids = rows.select("vec_id").distinct()
    alone = all_ids.select("vec_id", F.col("vec_id").alias("group_id"), F.lit(True).alias("keep"))
    sizes = rows.where("v IS NOT NULL AND size(v) > 0").groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    if sizes is None:
        return alone
    dim = sizes["d"]
    # vectors that share two hashes are one, under their least id
    usable = "forall(v, x -> x IS NOT NULL AND NOT isnan(x) AND abs(x) < float('inf')) AND exists(v, x -> x <> 0)"
    keyed = rows.where(F.size("v") == dim).where(usable).select("vec_id", F.xxhash64("v").alias("h1"), F.xxhash64(F.lit(3), "v").alias("h2"), "v")
    heads = written(keyed.groupBy("h1", "h2").agg(F.min(F.struct("vec_id", "v")).alias("x")).select("h1", "h2", "x.vec_id", "x.v"), "embedding-vectors")
    single = heads.select("vec_id", "v")
    cells = fit(single, dim, single.count(), cell_size, sample, most_centroid_bytes)
    if cells is None:
        return alone
    same = keyed.select("h1", "h2", F.col("vec_id").alias("v")).join(heads.select("h1", "h2", F.col("vec_id").alias("u")), ["h1", "h2"]).where("u <> v")
    placed = single.mapInArrow(_assign(cells, least), "cell int, vec_id long, home boolean, v array<float>")
    near = placed.repartition("cell").sortWithinPartitions("cell", F.desc("home")).mapInArrow(_compare(dim, least), "u long, v long")
    roots = components(near.union(same.select("u", "v")), "embedding-groups")
    out = all_ids.join(roots, all_ids["vec_id"] == roots["node"], "left").select("vec_id", F.coalesce("root", "vec_id").alias("group_id"))
    return out.withColumn("keep", F.col("vec_id") == F.col("group_id"))


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
