"""Product quantisation: codebooks, codes, lookup tables, scans over codes.

A codebook is an array [parts, centroids, part length]; vectors whose length does not divide
are padded with zeros. Lookup tables hold squared distances as integers of 1/2**30, so sums
and differences of entries are exact in any order.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.operators.search import matrix, query_blocks, rank_top
from hdvec.plans.scratch import materialise

SCALE = float(1 << 30)
TRAIN_SAMPLE = 100_000


def pad(x: np.ndarray, parts: int) -> np.ndarray:
    """[n, parts, length of a part]"""
    width = -(-x.shape[1] // parts)
    return np.pad(x, ((0, 0), (0, width * parts - x.shape[1]))).reshape(len(x), parts, width)


def first_codebook(df: DataFrame, parts: int, k: int) -> np.ndarray:
    """Centroid j of every part: that part of the vector with the j-th smallest id."""
    return pad(np.array([r[0] for r in df.orderBy("obj_id").limit(k).select("vec").collect()], np.float64), parts).transpose(1, 0, 2)


def lloyd(x: np.ndarray, k: int, iters: int, seed: int) -> np.ndarray:
    """k-means of the rows of ``x``; an emptied centre moves to the row farthest from its own."""
    rng = np.random.default_rng(seed)
    c = x[rng.permutation(len(x))[:k]].copy()
    for _ in range(iters):
        d = (x * x).sum(1)[:, None] - 2 * x @ c.T + (c * c).sum(1)
        near = d.argmin(1)
        count = np.bincount(near, minlength=len(c))
        total = np.stack([np.bincount(near, x[:, j], len(c)) for j in range(x.shape[1])], 1)
        c = np.where(count[:, None] > 0, total / np.maximum(count, 1)[:, None], c)
        for j in np.flatnonzero(count == 0):
            c[j] = x[d.min(1).argmax()]
    return c


def train_codebook(df: DataFrame, parts: int, k: int, iters: int = 15, seed: int = 1, sample: int = TRAIN_SAMPLE) -> np.ndarray:
    """k-means per part on ``sample`` vectors chosen by a hash of the id; one task per part."""
    chosen = df.orderBy(F.xxhash64("obj_id"), "obj_id").limit(sample).select("vec")
    x = pad(np.array([r[0] for r in chosen.collect()], np.float64), parts)
    spark = df.sparkSession
    shared = spark.sparkContext.broadcast(x)

    def one(batches):
        for batch in batches:
            for m in batch.column(0).to_pylist():
                c = lloyd(shared.value[:, m], k, iters, seed + m)
                yield pa.RecordBatch.from_arrays([pa.array([m], pa.int64()), pa.array([c.ravel().tolist()], pa.list_(pa.float64()))], ["part", "flat"])

    rows = spark.range(parts).repartition(parts).mapInArrow(one, "part long, flat array<double>").collect()
    return np.array([r[1] for r in sorted(rows)]).reshape(parts, -1, x.shape[2])


def codes_of(x: np.ndarray, book: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(code [n, parts], distance of each vector to its reconstruction); ties to the lower centroid."""
    y, out, err = pad(x, len(book)), np.empty((len(x), len(book)), np.int32), np.zeros(len(x))
    for m, c in enumerate(book):
        d = ((y[:, m, None, :] - c) ** 2).sum(-1)
        out[:, m] = d.argmin(1)
        err += d[np.arange(len(x)), out[:, m]]
    return out, np.sqrt(err)


def encode(df: DataFrame, book: np.ndarray) -> DataFrame:
    """obj_id, code, err (quantisation error)."""
    shared = df.sparkSession.sparkContext.broadcast(book)

    def run(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 1024):
                part = batch.slice(lo, 1024)
                code, err = codes_of(matrix(part.column(1)), shared.value)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(code.tolist(), pa.list_(pa.int32())), pa.array(err)], ["obj_id", "code", "err"])

    return df.select("obj_id", "vec").mapInArrow(run, "obj_id long, code array<int>, err double")


def packed(code):
    """Column: a code of up to 256 centroids a part as one byte a part."""
    return F.unhex(F.array_join(F.transform(code, lambda c: F.lpad(F.hex(c), 2, "0")), ""))


def decode(codes: DataFrame, book: np.ndarray, dim: int) -> DataFrame:
    """obj_id, vec: the reconstructions."""
    flat = F.array(*[F.array(*[F.array(*map(F.lit, c.tolist())) for c in part]) for part in book])
    parts = F.transform(F.col("code"), lambda c, m: F.get(F.get(flat, m), c))
    return codes.select("obj_id", F.slice(F.flatten(parts), 1, dim).alias("vec"))


def lookup_table(q: np.ndarray, book: np.ndarray) -> np.ndarray:
    """[parts, centroids] integers for one query."""
    return np.rint(((book - pad(q[None], len(book))[0][:, None, :]) ** 2).sum(-1) * SCALE).astype(np.int64)


def centroid_table(book: np.ndarray) -> np.ndarray:
    """[parts, centroids, centroids]: squared distances between centroids, for code-to-code distance."""
    return ((book[:, :, None, :] - book[:, None, :, :]) ** 2).sum(-1)


def adc(table: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """Sum of one entry per part."""
    return table[np.arange(codes.shape[1]), codes].sum(-1)


def adc_delta(parent: int, table: np.ndarray, parent_code: np.ndarray, code: np.ndarray) -> int:
    """The sum for ``code`` from its parent's, by two lookups for each part that differs."""
    m = np.flatnonzero(parent_code != code)
    return int(parent + (table[m, code[m]] - table[m, parent_code[m]]).sum())


def to_distance(total) -> np.ndarray:
    return np.sqrt(np.maximum(total, 0) / SCALE)


def adc_scan(codes: DataFrame, queries: DataFrame, book: np.ndarray, k: int | None = None, threshold: float | None = None) -> DataFrame:
    """The plain scan: ``parts`` lookups for every code. query_id, obj_id, dist (and rank with k)."""
    spark, out = codes.sparkSession, None
    for qids, q in query_blocks(queries):
        shared = spark.sparkContext.broadcast((qids, np.stack([lookup_table(v, book) for v in q])))

        def run(batches, shared=shared):
            ids, tables = shared.value
            for batch in batches:
                obj, code = batch.column(0).to_numpy(), matrix(batch.column(1)).astype(np.int64)
                for qid, table in zip(ids, tables):
                    d = to_distance(adc(table, code)) if len(obj) else np.empty(0)
                    order = np.lexsort((obj, d))[:k] if k else np.flatnonzero(d < threshold)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(order), qid)), pa.array(obj[order]), pa.array(d[order])], ["query_id", "obj_id", "dist"])

        part = codes.select("obj_id", "code").mapInArrow(run, "query_id long, obj_id long, dist double")
        out = part if out is None else out.unionByName(part)
    if out is None:
        out = spark.createDataFrame([], "query_id long, obj_id long, dist double")
    return rank_top(out, k) if k else out


def exact_scan(codes: DataFrame, base: DataFrame, queries: DataFrame, book: np.ndarray, k: int) -> DataFrame:
    """The exact k nearest by a scan of codes: what may beat the k-th smallest upper bound is verified on raw vectors.

    A vector lies within its quantisation error ``err`` of its code, so its distance is between
    code distance - err and code distance + err. However many candidates that leaves are verified.
    """
    spark, out = codes.sparkSession, None
    for block in query_blocks(queries):
        shared = spark.sparkContext.broadcast((block[0], np.stack([lookup_table(v, book) for v in block[1]])))

        def run(batches, shared=shared):
            ids, tables = shared.value
            for batch in batches:
                obj, code, err = batch.column(0).to_numpy(), matrix(batch.column(1)).astype(np.int64), batch.column(2).to_numpy()
                for qid, table in zip(ids, tables):
                    d = to_distance(adc(table, code)) if len(obj) else np.empty(0)
                    high = np.partition(d + err, k - 1)[k - 1] if len(d) >= k else np.inf
                    at = np.flatnonzero(d - err <= high + 1e-6)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), qid)), pa.array(obj[at]), pa.array((d - err)[at]), pa.array((d + err)[at])], ["query_id", "obj_id", "low", "high"])

        part = codes.select("obj_id", "code", "err").mapInArrow(run, "query_id long, obj_id long, low double, high double")
        out = part if out is None else out.unionByName(part)
    if out is None:
        return rank_top(spark.createDataFrame([], "query_id long, obj_id long, dist double"), k)
    found = materialise(out, "bounds")
    nth = rank_top(found.select("query_id", "obj_id", F.col("high").alias("dist")), k).where(F.col("rank") == k).select("query_id", F.col("dist").alias("bound"))
    kept = found.join(F.broadcast(nth), "query_id", "left").where(F.col("bound").isNull() | (F.col("low") <= F.col("bound") + 1e-6))
    return refine(kept, base, queries, k)


def group_codes(codes: DataFrame) -> DataFrame:
    """code, members (sorted), n, err: one row per distinct code."""
    return codes.groupBy("code").agg(F.sort_array(F.collect_list("obj_id")).alias("members"), F.count(F.lit(1)).alias("n"), F.max("err").alias("err"))


def refine(found: DataFrame, base: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """Re-rank candidates (query_id, obj_id) by the true distance."""
    from hdvec.functions.metrics import l2

    full = found.select("query_id", "obj_id").join(base.select("obj_id", "vec"), "obj_id").join(queries.select("query_id", F.col("vec").alias("q")), "query_id")
    return rank_top(full.select("query_id", "obj_id", l2("vec", "q").alias("dist")), k)


def code_diff(a, b):
    """Column: number of parts in which two codes differ (an edge's weight)."""
    return F.size(F.filter(F.zip_with(a, b, lambda x, y: x != y), lambda x: x))


def _tree_edges(codes: np.ndarray, max_diff: int) -> list[tuple[int, int, int]]:
    """Minimum spanning forest of edges up to ``max_diff``, by masked buckets.

    For h = 1, 2, ... codes equal outside h masked parts fall into one bucket and are linked
    in a star where they are not connected yet; all closer pairs are linked by then, so such
    an edge weighs exactly h.
    """
    n, parts = codes.shape
    root = np.arange(n)

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    edges: list[tuple[int, int, int]] = []
    for h in range(1, min(max_diff, parts) + 1):
        for mask in combinations(range(parts), h):
            rest = np.delete(codes, mask, axis=1)
            bucket = np.unique(rest, axis=0, return_inverse=True)[1].ravel() if rest.shape[1] else np.zeros(n, int)
            order = np.argsort(bucket, kind="stable")
            heads = order[np.searchsorted(bucket[order], np.arange(bucket.max() + 1))][bucket] if n else order
            for i in np.flatnonzero(heads != np.arange(n)):
                a, b = find(i), find(heads[i])
                if a != b:
                    root[max(a, b)] = min(a, b)
                    edges.append((int(heads[i]), int(i), h))
        if len(edges) == n - 1:
            break
    return edges


def prim_edges(codes: np.ndarray) -> list[tuple[int, int, int]]:
    """Minimum spanning tree of the complete graph, the reference."""
    n = len(codes)
    if n < 2:
        return []
    best, link, out = (codes != codes[0]).sum(1), np.zeros(n, int), []
    open_ = np.ones(n, bool)
    open_[0] = False
    for _ in range(n - 1):
        i = int(np.where(open_, best, np.iinfo(np.int64).max).argmin())
        out.append((int(link[i]), i, int(best[i])))
        open_[i] = False
        d = (codes != codes[i]).sum(1)
        closer = open_ & (d < best)
        best, link = np.where(closer, d, best), np.where(closer, i, link)
    return out


def tree_edges(codes: np.ndarray, method: str = "buckets", max_diff: int | None = None) -> list[tuple[int, int, int]]:
    """(a, b, weight). ``max_diff`` cuts off edges that would save no lookups (prim ignores it)."""
    return prim_edges(codes) if method == "prim" else _tree_edges(codes, codes.shape[1] if max_diff is None else max_diff)
