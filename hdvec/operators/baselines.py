"""Other families of search for comparison: random-projection hashing, sketches, proximity graphs."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.ml.feature import BucketedRandomProjectionLSH
from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.operators.pq import refine
from hdvec.operators.search import EXACT_ROWS, TILE, matrix, query_blocks, rank_top


def lsh_search(base: DataFrame, queries: DataFrame, k: int, tables: int = 8, width: float = 0.6, seed: int = 5) -> DataFrame:
    """Candidates share a bucket in any of ``tables`` random projections; verified by true distance.

    Queries and their buckets are shared, rows meet them and are verified in the task, and the ``k`` best of each batch leave it.
    """
    spark, out = base.sparkSession, None
    model = BucketedRandomProjectionLSH(inputCol="f", outputCol="h", bucketLength=width, numHashTables=tables, seed=seed).fit(base.withColumn("f", array_to_vector("vec")))

    def keyed(df, name):
        return model.transform(df.withColumn("f", array_to_vector("vec"))).select(name, "vec", F.transform("h", lambda v: F.xxhash64(v.cast("string"))).alias("keys"))

    rows = keyed(base, "obj_id")
    for ids, q in query_blocks(queries):
        asked = pa.table({"query_id": pa.array(ids), "vec": pa.array(q.tolist(), pa.list_(pa.float64()))})
        asked = keyed(spark.createDataFrame(asked), "query_id").toArrow().combine_chunks()
        shared = spark.sparkContext.broadcast((asked.column("query_id").to_numpy(), *(matrix(asked.column(c).combine_chunks(), t) for c, t in (("vec", np.float64), ("keys", np.int64)))))
        part = rows.mapInArrow(lambda it, shared=shared: _met(it, shared, k), "query_id long, obj_id long, dist double")
        out = part if out is None else out.unionByName(part)
    return rank_top(spark.createDataFrame([], "query_id long, obj_id long, dist double") if out is None else out, k)


def _met(batches, shared, k: int):
    """Per batch: the ``k`` nearest rows to each query of those that share a bucket with it, in tiles of a bounded number of pairs."""
    ids, q, keys = shared.value
    norm = (q * q).sum(1)
    step = max(1, TILE // max(1, len(ids)))
    for batch in batches:
        found = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))]
        for lo in range(0, batch.num_rows, step):
            part = batch.slice(lo, step)
            obj, x, own = part.column(0).to_numpy(), matrix(part.column(1)), matrix(part.column(2), np.int64)
            same = np.zeros((len(ids), len(obj)), bool)
            for t in range(own.shape[1]):
                same |= keys[:, t, None] == own[:, t]
            size = (x * x).sum(1)
            about = np.where(same, size - 2 * q @ x.T + norm[:, None], np.inf)
            cut = np.partition(about, k - 1, axis=1)[:, k - 1] if len(obj) > k else np.full(len(ids), np.inf)
            at, row = np.nonzero(same & (about <= (cut + 1e-9 * (norm + size.max()) + 1e-12)[:, None]))
            d = np.concatenate([np.empty(0), *[np.sqrt(((x[row[c : c + EXACT_ROWS]] - q[at[c : c + EXACT_ROWS]]) ** 2).sum(1)) for c in range(0, len(at), EXACT_ROWS)]])
            found.append((at, obj[row], d))
        at, obj, d = (np.concatenate(c) for c in zip(*found))
        order = np.lexsort((obj, d, at))
        at, obj, d = at[order], obj[order], d[order]
        keep = np.arange(len(at)) - np.searchsorted(at, at) < k
        yield pa.RecordBatch.from_arrays([pa.array(ids[at[keep]]), pa.array(obj[keep]), pa.array(d[keep])], ["query_id", "obj_id", "dist"])


def sketch_search(base: DataFrame, queries: DataFrame, k: int, bits: int = 256, candidates: int | None = None, seed: int = 6) -> DataFrame:
    """Sign-of-projection sketches; the nearest by Hamming distance are verified by true distance.

    ``candidates``: by default a fifth of the table, at least 100, so recall does not fall as the table grows.
    """
    spark, out = base.sparkSession, None
    candidates = candidates or max(100, base.count() // 5)
    for ids, q in query_blocks(queries):
        planes = np.random.default_rng(seed).normal(size=(q.shape[1], bits))
        shared = spark.sparkContext.broadcast((ids, planes, np.packbits(q @ planes > 0, axis=1)))

        def run(batches, shared=shared):
            ids, planes, qs = shared.value
            for batch in batches:
                obj, x = batch.column(0).to_numpy(), matrix(batch.column(1))
                if not len(obj):
                    continue
                sk = np.packbits(x @ planes > 0, axis=1)
                for qid, s in zip(ids, qs):
                    d = np.bitwise_count(sk ^ s).sum(1)
                    at = np.lexsort((obj, d))[:candidates]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), qid)), pa.array(obj[at]), pa.array(d[at].astype(float))], ["query_id", "obj_id", "dist"])

        part = base.select("obj_id", "vec").mapInArrow(run, "query_id long, obj_id long, dist double")
        out = part if out is None else out.unionByName(part)
    return refine(rank_top(out, candidates), base, queries, k)


def neighbour_graph(x: np.ndarray, degree: int) -> np.ndarray:
    """Nearest ``degree`` rows of each row, in blocks."""
    out = np.empty((len(x), min(degree, len(x) - 1)), np.int64)
    norm = (x * x).sum(1)
    for lo in range(0, len(x), 1024):
        d = norm - 2 * x[lo : lo + 1024] @ x.T
        d[np.arange(len(d)), np.arange(lo, lo + len(d))] = np.inf
        out[lo : lo + 1024] = np.argpartition(d, out.shape[1] - 1, axis=1)[:, : out.shape[1]]
    return out


def graph_search(base: DataFrame, queries: DataFrame, k: int, degree: int = 16, beam: int = 48, cell_size: int = 5000) -> DataFrame:
    """Best-first search over a neighbour graph per cell of about ``cell_size`` vectors; cells' answers are merged."""
    spark, out = base.sparkSession, None
    cells = max(1, base.count() // cell_size)
    dealt = base.withColumn("cell", F.pmod(F.xxhash64("obj_id"), F.lit(cells)))
    for block in query_blocks(queries):
        shared = spark.sparkContext.broadcast(block)
        part = dealt.groupBy("cell").applyInPandas(_walker(shared, k, degree, beam), "query_id long, obj_id long, dist double")
        out = part if out is None else out.unionByName(part)
    return rank_top(out, k)


def _walker(shared, k, degree, beam):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("obj_id")
        obj, x = pdf["obj_id"].to_numpy(), np.stack(pdf["vec"]).astype(float)
        near = neighbour_graph(x, degree) if len(x) > 1 else np.empty((1, 0), np.int64)
        both = [set(r) for r in near.tolist()]
        for i, r in enumerate(near.tolist()):
            for j in r:
                both[j].add(i)
        both, rows = [np.array(sorted(r), np.int64) for r in both], []
        for qid, q in zip(*shared.value):
            seen, best, done = np.zeros(len(x), bool), [], set()  # best: (distance, turn, row) of the nearest seen, ascending
            new, turn = np.arange(0, len(x), max(1, len(x) // 8)), 0
            while True:
                seen[new] = True
                d = np.sqrt(((x[new] - q) ** 2).sum(1))
                best = sorted([*best, *zip(d.tolist(), range(turn, turn + len(new)), new.tolist())])[: max(k, beam)]
                turn += len(new)
                todo = next((i for _, _, i in best[:beam] if i not in done), None)
                if todo is None:
                    break
                done.add(todo)
                new = both[todo][~seen[both[todo]]]
            rows += [(qid, obj[i], d) for d, _, i in best[:k]]
        return pd.DataFrame(rows, columns=["query_id", "obj_id", "dist"])

    return run


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """query_id, recall: share of the true neighbours that were found."""
    hit = truth.join(found.select("query_id", "obj_id", F.lit(1).alias("hit")), ["query_id", "obj_id"], "left")
    return hit.groupBy("query_id").agg(F.avg(F.coalesce("hit", F.lit(0))).alias("recall"))
