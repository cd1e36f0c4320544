"""Similarity search, join and group-by over dense vectors, exact.

Tables have obj_id (long) and vec (array of numbers); queries have query_id and vec.

Special inputs: null vectors take no part (``ingest_vectors`` rejects them by reason, as it does
other lengths, which raise here); vectors without a cosine (zero, NaN) are in no answer by
cosine; ties of distances go to the smaller id; repeated rows are answers like others; empty
tables give no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hdvec.functions import metrics as M
from hdvec.operators.components import connected_components
from hdvec.plans.scratch import materialise

QUERY_BLOCK_BYTES = 32 << 20
CHUNK, MAX_CELLS = 4096, 8192
TILE, TILE_QUERIES, EXACT_ROWS = 1 << 20, 512, 1 << 14  # distances and queries of a tile, pairs computed exactly at once
SLACK = 1e-6


def matrix(column: pa.Array, kind=np.float64) -> np.ndarray:
    """Array column of equal lengths as a matrix, of doubles by default."""
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(kind)
    return flat.reshape(len(column), -1) if len(column) else flat.reshape(0, 0)


def query_blocks(queries: DataFrame, block_bytes: int = QUERY_BLOCK_BYTES) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, matrix) blocks of bounded size; the driver holds one block at a time."""
    ids, rows, size = [], [], 0
    for r in queries.where("vec is not null").select("query_id", "vec").toLocalIterator():
        ids.append(r[0])
        rows.append(r[1])
        size += 8 * len(r[1])
        if size >= block_bytes:
            yield np.array(ids, np.int64), np.array(rows, np.float64)
            ids, rows, size = [], [], 0
    if ids:
        yield np.array(ids, np.int64), np.array(rows, np.float64)


def _found(q, o, d) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(o, pa.int64()), pa.array(d, pa.float64())], ["query_id", "obj_id", "dist"])


def _scan(batches, shared, metric: str, p: float, k: int | None, threshold: float | None, inclusive: bool, exclude_self: bool):
    """Per task: the k best of each query, or all within the threshold. Similarities count downwards.

    Queries and rows meet in tiles of at most TILE distances, whatever the sizes of block and batch.
    """
    qids, q = shared.value
    sign = -1.0 if metric in M.SIMILARITIES else 1.0
    best = [(np.empty(0), np.empty(0, np.int64), np.empty(0, np.int64))] * -(-len(qids) // TILE_QUERIES)  # value, id, query's place
    for batch in batches:
        for lo in range(0, batch.num_rows, TILE // TILE_QUERIES):
            part = batch.slice(lo, TILE // TILE_QUERIES)
            ids, x = part.column(0).to_numpy(), matrix(part.column(1))
            for t, at in enumerate(range(0, len(qids), TILE_QUERIES)):
                name, y = qids[at : at + TILE_QUERIES], q[at : at + TILE_QUERIES]
                d = sign * M.block(metric, x, y, p)
                if exclude_self:
                    d[name[:, None] == ids] = np.nan
                if k is None:
                    qi, xi = np.nonzero(d <= sign * threshold + SLACK)
                    value = _exact(metric, y, qi, x, xi, p)
                    keep = sign * value <= sign * threshold if inclusive else sign * value < sign * threshold
                    yield _found(name[qi[keep]], ids[xi[keep]], value[keep])
                    continue
                value, obj, place = best[t]
                cut = np.partition(d, k - 1, axis=1)[:, k - 1] if len(ids) >= k else np.full(len(name), np.inf)
                cut = np.where(np.isnan(cut), np.inf, cut)
                full = np.bincount(place, minlength=len(name)) >= k
                worst = np.full(len(name), -np.inf)
                np.maximum.at(worst, place, value)
                cut = np.where(full, np.minimum(cut, worst), cut) + SLACK
                qi, xi = np.nonzero(d <= cut[:, None])
                value, obj, place = np.concatenate([value, sign * _exact(metric, y, qi, x, xi, p)]), np.concatenate([obj, ids[xi]]), np.concatenate([place, qi])
                order = np.lexsort((obj, value, place))
                place = place[order]
                keep = np.arange(len(place)) - np.searchsorted(place, place) < k
                best[t] = value[order][keep], obj[order][keep], place[keep]
    if k is not None:
        for t, (value, obj, place) in enumerate(best):
            yield _found(qids[t * TILE_QUERIES + place], obj, sign * value)


def _exact(metric: str, q: np.ndarray, qi: np.ndarray, x: np.ndarray, xi: np.ndarray, p: float) -> np.ndarray:
    """Values of the named pairs of rows, a bounded number at a time."""
    cuts = range(0, len(qi), EXACT_ROWS)
    return np.concatenate([np.empty(0), *[M.exact(metric, q[qi[c : c + EXACT_ROWS]], x[xi[c : c + EXACT_ROWS]], p) for c in cuts]])


def _search(base: DataFrame, queries: DataFrame, **how) -> DataFrame:
    spark, out = base.sparkSession, None
    for block in query_blocks(queries):
        shared = spark.sparkContext.broadcast(block)
        part = base.where("vec is not null").select("obj_id", "vec").mapInArrow(lambda it, s=shared: _scan(it, s, **how), "query_id long, obj_id long, dist double")
        out = part if out is None else out.unionByName(part)
    return spark.createDataFrame([], "query_id long, obj_id long, dist double") if out is None else out


def rank_top(found: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """The coordinator's step: the k best of each query over all partial results; ids break ties."""
    value = F.desc("dist") if metric in M.SIMILARITIES else F.asc("dist")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(value, "obj_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k)


def knn_search(base: DataFrame, queries: DataFrame, k: int, metric: str = "l2", p: float = 2.0, exclude_self: bool = False) -> DataFrame:
    """query_id, obj_id, dist, rank: the k nearest (most similar) objects; fewer if the table is smaller."""
    if k <= 0:
        return base.sparkSession.createDataFrame([], "query_id long, obj_id long, dist double, rank int")
    return rank_top(_search(base, queries, metric=metric, p=p, k=k, threshold=None, inclusive=False, exclude_self=exclude_self), k, metric)


def range_search(base: DataFrame, queries: DataFrame, threshold: float, metric: str = "l2", p: float = 2.0, inclusive: bool = False, exclude_self: bool = False) -> DataFrame:
    """query_id, obj_id, dist: all objects nearer than (more similar than) the threshold."""
    return _search(base, queries, metric=metric, p=p, k=None, threshold=threshold, inclusive=inclusive, exclude_self=exclude_self)


def pivots(df: DataFrame, n: int) -> np.ndarray:
    """``n`` vectors chosen by a hash of the id: centres of the join's cells."""
    return np.array([r[0] for r in df.orderBy(F.xxhash64("obj_id"), "obj_id").limit(n).select("vec").collect()], np.float64)


def _place(batches, shared, epsilon: float, radii: np.ndarray | None):
    """Cells of each vector: without radii its home and the distance; with radii all cells it may have partners in."""
    centres = shared.value
    for batch in batches:
        ids, x = batch.column(0).to_numpy(), matrix(batch.column(1))
        d = M.block("l2", x, centres) if len(ids) else np.empty((len(centres), 0))
        if radii is None:
            home = d.argmin(0) if len(ids) else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(home, pa.int32()), pa.array(d[home, np.arange(len(ids))], pa.float64())], ["obj_id", "vec", "cell", "far"])
        else:
            c, i = np.nonzero(d <= radii[:, None] + epsilon + SLACK)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(i)), batch.column(1).take(pa.array(i)), pa.array(c, pa.int32())], ["obj_id", "vec", "cell"])


def _pair_blocks(batches, metric: str, threshold: float, inclusive: bool, own: bool):
    sign = -1.0 if metric in M.SIMILARITIES else 1.0
    for batch in batches:
        for row in range(batch.num_rows):
            li, lv, ri, rv = (batch.column(j)[row].values for j in range(4))
            a, b, x, y = li.to_numpy(), ri.to_numpy(), matrix(lv), matrix(rv)
            i, j = np.nonzero(sign * M.block(metric, y, x) <= sign * threshold + SLACK)
            if own:
                keep = a[i] < b[j]
                i, j = i[keep], j[keep]
            value = M.exact(metric, x[i], y[j])
            keep = sign * value <= sign * threshold if inclusive else sign * value < sign * threshold
            yield pa.RecordBatch.from_arrays([pa.array(a[i[keep]], pa.int64()), pa.array(b[j[keep]], pa.int64()), pa.array(value[keep], pa.float64())], ["l_id", "r_id", "dist"])


def _packed(df: DataFrame, counts: DataFrame, side: str) -> DataFrame:
    """Blocks of at most about CHUNK vectors of one cell, as one row each."""
    part = F.pmod(F.xxhash64("obj_id"), F.ceil(F.col("n") / CHUNK)).alias("part")
    return df.join(counts, "cell").select("cell", part, "obj_id", "vec").groupBy("cell", "part").agg(
        F.collect_list("obj_id").alias(f"{side}_ids"), F.collect_list("vec").alias(f"{side}_vecs")
    )


def similarity_join(left: DataFrame, right: DataFrame | None, threshold: float, metric: str = "l2", inclusive: bool = False, n_cells: int | None = None) -> DataFrame:
    """l_id, r_id, dist of all pairs within the threshold; without ``right`` each pair of ``left`` once, l_id < r_id.

    Left vectors live in the cell of their nearest pivot. A right vector goes to every cell
    whose radius it reaches within the threshold, so blocks meet in an equi-join on the cell
    and the left block's number (a large cell is many tasks) and no pair is lost. The number of
    cells grows with the table. Cosine works on unit vectors; inner product has one cell.
    """
    spark, own = left.sparkSession, right is None
    left = left.where("vec is not null").select("obj_id", "vec")
    right = left if own else right.where("vec is not null").select("obj_id", "vec")
    n_cells = n_cells or min(MAX_CELLS, max(16, left.count() // CHUNK))
    if metric == "dot":
        homes, visits = left.withColumn("cell", F.lit(0)), right.withColumn("cell", F.lit(0))
    else:
        unit = metric == "cosine"
        a, b = (M.normalise(left), M.normalise(right)) if unit else (left, right)
        epsilon = M.cosine_threshold_to_l2(threshold) if unit else threshold
        centres = pivots(a, n_cells)
        if not len(centres):
            return spark.createDataFrame([], "l_id long, r_id long, dist double")
        shared = spark.sparkContext.broadcast(centres)
        a, b = (x.withColumn("vec", F.col("vec").cast("array<double>")) for x in (a, b))
        homes = a.mapInArrow(lambda it: _place(it, shared, epsilon, None), "obj_id long, vec array<double>, cell int, far double")
        homes = materialise(homes, "homes")
        radii = np.full(len(centres), -np.inf)
        for cell, far in homes.groupBy("cell").agg(F.max("far")).collect():
            radii[cell] = far
        visits = b.mapInArrow(lambda it: _place(it, shared, epsilon, radii), "obj_id long, vec array<double>, cell int")
        homes = homes.drop("far")
    sizes = [F.broadcast(x.groupBy("cell").agg(F.count(F.lit(1)).alias("n"))) for x in (homes, visits)]
    parts = sizes[0].select("cell", F.explode(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("n") / CHUNK) - 1)).alias("part"))
    every = _packed(visits, sizes[1], "r").drop("part").join(F.broadcast(parts), "cell")
    blocks = _packed(homes, sizes[0], "l").hint("shuffle_hash").join(every, ["cell", "part"]).drop("cell", "part")
    return blocks.mapInArrow(lambda it: _pair_blocks(it, metric, threshold, inclusive, own), "l_id long, r_id long, dist double")


def knn_join(left: DataFrame, right: DataFrame | None, k: int, metric: str = "l2") -> DataFrame:
    """l_id, r_id, dist, rank: the k partners of each left row; without ``right`` others of the same table."""
    found = knn_search(left if right is None else right, left.withColumnRenamed("obj_id", "query_id"), k, metric, exclude_self=right is None)
    return found.withColumnsRenamed({"query_id": "l_id", "obj_id": "r_id"})


def join_per_search(left: DataFrame, right: DataFrame | None, threshold: float, metric: str = "l2") -> DataFrame:
    """The join as one range search per left row (in blocks of queries): the baseline."""
    found = range_search(left if right is None else right, left.withColumnRenamed("obj_id", "query_id"), threshold, metric, exclude_self=right is None)
    pairs = found.withColumnsRenamed({"query_id": "l_id", "obj_id": "r_id"})
    return pairs.where("l_id < r_id") if right is None else pairs


def groupby_pairs(nodes: DataFrame, pairs: DataFrame) -> DataFrame:
    """obj_id, cluster_id (smallest id reachable); objects without a pair are their own cluster."""
    comps = connected_components(pairs, "l_id", "r_id")
    return nodes.select("obj_id").join(comps, F.col("obj_id") == F.col("node"), "left").select("obj_id", F.coalesce("component", "obj_id").alias("cluster_id"))


def similarity_groupby(df: DataFrame, threshold: float | None = None, metric: str = "l2", strategy: str = "join", k: int | None = None, mutual: bool = True) -> DataFrame:
    """Clusters of the similarity graph: by threshold, or linking k nearest neighbours (mutual ones, or either way)."""
    if k is not None:
        e = knn_join(df, None, k, metric).select("l_id", "r_id")
        pairs = e.intersect(e.select(F.col("r_id").alias("l_id"), F.col("l_id").alias("r_id"))) if mutual else e
    else:
        pairs = (join_per_search if strategy == "per_search" else similarity_join)(df, None, threshold, metric)
    return groupby_pairs(df, pairs)


def deduplicate(df: DataFrame, clusters: DataFrame, order_by: list) -> DataFrame:
    """The first row of each cluster under ``order_by``."""
    rows = df.join(clusters, "obj_id")
    best = rows.groupBy("cluster_id").agg(F.min(F.struct(*order_by, "obj_id"))["obj_id"].alias("obj_id"))
    return rows.join(best, ["cluster_id", "obj_id"], "left_semi")
