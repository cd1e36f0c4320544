"""Sparse vectors: inverted index, prefix filter and refinement.

Long form: (obj_id, term, w). Sets have w = 1. Thresholds of set similarity are fractions
num/den, compared as integers, so ties with a threshold are exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hdvec.operators import setjoin
from hdvec.plans.scratch import materialise

BLOCK_WORDS = 1 << 19  # words of a block of documents
COUNTED = "block long, ids array<long>, ends array<int>, postings int, codes binary, tf binary, terms array<string>, n array<int>"
RANKED = "block long, ids array<long>, ends array<int>, postings int, codes binary, tf binary, ranks array<int>, dfs array<long>"
VECTORS = "obj_id long, terms array<string>, weights array<double>"


def tokens(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """obj_id, terms: the distinct lower-case runs of letters and digits."""
    words = F.array_distinct(F.filter(F.split(F.lower(text_col), r"[^\p{L}\p{N}]+"), lambda x: x != ""))
    return df.select(F.col(id_col).alias("obj_id"), words.alias("terms"))


def set_rows(sets: DataFrame, set_col: str = "terms") -> DataFrame:
    """obj_id, term, n (size of the set); empty sets have no rows and are similar to nothing."""
    return sets.select("obj_id", F.size(set_col).alias("n"), F.explode(set_col).alias("term"))


def term_order(rows: DataFrame) -> DataFrame:
    """term, df: the rare-first order is by (df, term)."""
    return rows.groupBy("term").agg(F.count(F.lit(1)).alias("df"))


def postings(rows: DataFrame) -> DataFrame:
    return rows.join(term_order(rows), "term")


def prefix_rows(rows: DataFrame, num: int, den: int, inclusive: bool) -> DataFrame:
    """The rarest terms of each set, as many as two sets within the threshold must share one of; with the place."""
    place = F.row_number().over(Window.partitionBy("obj_id").orderBy("df", "term"))
    need = F.expr(f"(n * {num} + {den - 1}) div {den}") if inclusive else F.expr(f"(n * {num}) div {den} + 1")
    return postings(rows).withColumn("place", place).where(F.col("place") <= F.col("n") - need + 1)


def _within(overlap, union, num: int, den: int, inclusive: bool):
    return overlap * den >= union * num if inclusive else overlap * den > union * num


def jaccard_candidates(left: DataFrame, right: DataFrame | None, num: int, den: int, inclusive: bool = True, positional: bool = True) -> DataFrame:
    """l_id, r_id that pass the prefix, length and (optionally) positional filter; the self-join has l_id < r_id.

    Both sides rank terms by the same order: the document frequency over both tables.
    """
    own = right is None
    both = left if own else left.unionByName(right)
    df = term_order(both)
    place = F.row_number().over(Window.partitionBy("obj_id").orderBy("df", "term"))
    need = F.expr(f"(n * {num} + {den - 1}) div {den}") if inclusive else F.expr(f"(n * {num}) div {den} + 1")

    def prefix(rows):
        return materialise(rows.join(df, "term").withColumn("place", place).where(F.col("place") <= F.col("n") - need + 1).select("term", "obj_id", "n", "place"), "prefixes")

    def named(rows, side):
        return rows.select("term", *[F.col(c).alias(f"{side}_{x}") for c, x in (("obj_id", "id"), ("n", "n"), ("place", "place"))])

    light = prefix(left)
    pairs = named(light, "l").join(named(light if own else prefix(right), "r"), "term").where(_within(F.least("l_n", "r_n"), F.greatest("l_n", "r_n"), num, den, inclusive))
    if own:
        pairs = pairs.where("l_id < r_id")
    if positional:
        # from a common term at these places on, at most this many are shared; the first common term has them all after it
        most = F.lit(1) + F.least(F.col("l_n") - F.col("l_place"), F.col("r_n") - F.col("r_place"))
        pairs = pairs.where(_within(most, F.col("l_n") + F.col("r_n") - most, num, den, inclusive))
    return pairs.select("l_id", "r_id").distinct()


def jaccard_join(left: DataFrame, right: DataFrame | None, num: int, den: int, inclusive: bool = True, positional: bool = True) -> DataFrame:
    """l_id, r_id, overlap, union_size, sim of all pairs of sets within the threshold."""
    left, right = materialise(left, "sets"), right if right is None else materialise(right, "sets")
    if right is None:
        return setjoin.self_join(left, num, den, inclusive).withColumn("sim", F.col("overlap") / F.col("union_size"))
    pairs = jaccard_candidates(left, right, num, den, inclusive, positional)
    other = right
    a = left.groupBy(F.col("obj_id").alias("l_id")).agg(F.collect_set("term").alias("l_terms"))
    b = other.groupBy(F.col("obj_id").alias("r_id")).agg(F.collect_set("term").alias("r_terms"))
    full = pairs.join(a, "l_id").join(b, "r_id").withColumn("overlap", F.size(F.array_intersect("l_terms", "r_terms")).cast("long"))
    full = full.withColumn("union_size", F.size("l_terms") + F.size("r_terms") - F.col("overlap"))
    return full.where(_within(F.col("overlap"), F.col("union_size"), num, den, inclusive)).select(
        "l_id", "r_id", "overlap", F.col("union_size").cast("long").alias("union_size"), (F.col("overlap") / F.col("union_size")).alias("sim")
    )


def jaccard_search(base: DataFrame, queries: DataFrame, k: int | None = None, num: int = 0, den: int = 1, inclusive: bool = False) -> DataFrame:
    """query_id, obj_id, sim (and rank with ``k``) by accumulating postings; objects that share nothing are never returned."""
    found = setjoin.search(base, queries, k, num, den, inclusive)
    if k is None:
        return found
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("sim"), "obj_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "obj_id", "sim", "rank")


def tfidf(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """obj_id, term, tf, df, w: tf * ln((N+1)/(df+1)), unit norm; terms of weight 0 are left out."""
    words = F.filter(F.split(F.lower(text_col), r"[^\p{L}\p{N}]+"), lambda x: x != "")
    tf = df.select(F.col(id_col).alias("obj_id"), F.explode(words).alias("term")).groupBy("obj_id", "term").agg(F.count(F.lit(1)).alias("tf"))
    total = df.count()
    rows = tf.join(term_order(tf), "term").withColumn("w", F.col("tf") * F.log(F.lit(total + 1.0) / (F.col("df") + 1.0))).where("w > 0")
    norm = rows.groupBy("obj_id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return rows.join(norm, "obj_id").select("obj_id", "term", "tf", "df", (F.col("w") / F.col("norm")).alias("w"))


def _one(values, kind: pa.DataType) -> pa.Array:
    """A list column of one row."""
    values = pa.array(values, kind)
    return pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), values)


def _packed(values: np.ndarray) -> bytes:
    """Integers modulo 2**32 as compressed planes of their four bytes."""
    planes = values.astype("<u4").view(np.uint8).reshape(-1, 4).T
    return pa.compress(np.ascontiguousarray(planes).tobytes(), codec="zstd", asbytes=True)


def _unpacked(data: bytes, n: int) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(data, 4 * n, codec="zstd", asbytes=True), np.uint8).reshape(4, n) if n else np.empty((4, 0), np.uint8)
    return np.ascontiguousarray(planes.T).view("<u4").reshape(-1).astype(np.int64)


def _counted(batches) -> Iterator[pa.RecordBatch]:
    """Blocks of (obj_id, words): the distinct words, in how many documents each stands, and each document's words as places among them."""
    block = TaskContext.get().partitionId() << 33
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.list_value_length(batch.column(1)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        lo = 0
        while lo < batch.num_rows:
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + BLOCK_WORDS, "right")))
            part = batch.slice(lo, hi - lo)
            size = pc.fill_null(pc.list_value_length(part.column(1)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            coded = part.column(1).flatten().dictionary_encode()
            width = max(1, len(coded.dictionary))
            key, tf = np.unique(np.repeat(np.arange(hi - lo), size) * width + coded.indices.to_numpy(zero_copy_only=False), return_counts=True)
            code, stop = key % width, np.cumsum(np.bincount(key // width, minlength=hi - lo))
            n = np.bincount(code, minlength=len(coded.dictionary))[: len(coded.dictionary)]
            step = np.diff(code, prepend=0)  # small within a document, as places ascend; steps back wrap around
            columns = [pa.array([block]), _one(part.column(0), pa.int64()), _one(stop, pa.int32()), pa.array([len(key)], pa.int32()), *(pa.array([_packed(c)], pa.binary()) for c in (step, tf)), _one(coded.dictionary, pa.string()), _one(n, pa.int32())]
            yield pa.RecordBatch.from_arrays(columns, ["block", "ids", "ends", "postings", "codes", "tf", "terms", "n"])
            block, lo = block + 1, hi


def _weighed(batches, total: int) -> Iterator[pa.RecordBatch]:
    """Unit vectors (obj_id, terms, weights) of the documents of blocks that have their words' document frequencies."""
    for batch in batches:
        for i in range(batch.num_rows):
            ids, terms = (batch.slice(i, 1).column(c).flatten() for c in ("ids", "terms"))
            ends, df = (batch.slice(i, 1).column(c).flatten().to_numpy() for c in ("ends", "dfs"))
            step, tf = (_unpacked(batch.column(c)[i].as_py(), batch.column("postings")[i].as_py()) for c in ("codes", "tf"))
            code = np.cumsum(step.astype(np.uint32), dtype=np.uint32).astype(np.int64)
            row, w = np.repeat(np.arange(len(ids)), np.diff(ends, prepend=0)), tf * np.log((total + 1.0) / (df[code] + 1.0))
            row, code, w = row[w > 0], code[w > 0], w[w > 0]
            norm, at = np.sqrt(np.bincount(row, w * w, len(ids))), np.concatenate([[0], np.cumsum(np.bincount(row, minlength=len(ids)))])
            lists = [pa.ListArray.from_arrays(pa.array(at, pa.int32()), x) for x in (terms.take(pa.array(code)), pa.array(w / norm[row]))]
            out = pa.RecordBatch.from_arrays([ids, *lists], ["obj_id", "terms", "weights"])
            yield out.filter(pc.and_(ids.is_valid(), pa.array(np.diff(at) > 0)))


def _blocks(df: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """Stored blocks of documents, and (block, pos, term, n): their distinct words. Words are counted where the document stands."""
    words = F.filter(F.split(F.lower(text_col), r"[^\p{L}\p{N}]+"), lambda x: x != "")
    docs = df.select(F.col(id_col).cast("long").alias("obj_id"), words.alias("words"))
    if not docs.groupBy("obj_id").count().where("count > 1").isEmpty():  # rows of one id are one document
        docs = docs.groupBy("obj_id").agg(F.flatten(F.collect_list("words")).alias("words"))
    blocks = materialise(docs.mapInArrow(_counted, COUNTED), "counts")
    words = blocks.select("block", F.posexplode(F.arrays_zip("terms", "n")).alias("pos", "x"))
    return blocks, words.select("block", "pos", F.col("x.terms").alias("term"), F.col("x.n").alias("n"))


def tfidf_vectors(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """obj_id, terms, weights: the weights of ``tfidf``, a row for each document that has any.

    What moves is the distinct words of each block of documents, there with their
    count and back with the document frequency, and the block; weights are formed from the stored blocks whenever they are read.
    """
    blocks, words = _blocks(df, id_col, text_col)
    found = words.select("block", "pos", "term").join(words.groupBy("term").agg(F.sum("n").alias("df")), "term")
    found = found.groupBy("block").agg(F.sort_array(F.collect_list(F.struct("pos", "df"))).alias("d")).select("block", F.transform("d", lambda x: x["df"]).alias("dfs"))
    told, total = materialise(blocks.drop("n").join(found, "block"), "blocks"), df.count()
    return told.mapInArrow(lambda it: _weighed(it, total), VECTORS)


def _ordered(batches) -> Iterator[pa.RecordBatch]:
    """Blocks with their words' ranks, the words in that order, so that a document's rare words come first."""
    for batch in batches:
        for i in range(batch.num_rows):
            one, n = batch.slice(i, 1), batch.column("postings")[i].as_py()
            ends, ranks, dfs = (one.column(c).flatten().to_numpy() for c in ("ends", "ranks", "dfs"))
            step, tf = (_unpacked(one.column(c)[0].as_py(), n) for c in ("codes", "tf"))
            order, place, width = np.argsort(ranks), np.empty(len(ranks), np.int64), max(1, len(ranks))
            place[order] = np.arange(len(ranks))
            key = np.repeat(np.arange(len(ends)), np.diff(ends, prepend=0)) * width + place[np.cumsum(step.astype(np.uint32), dtype=np.uint32)]
            at = np.argsort(key)
            packed = (pa.array([_packed(c)], pa.binary()) for c in (np.diff(key[at] % width, prepend=0), tf[at]))
            columns = [*(one.column(c) for c in ("block", "ids", "ends", "postings")), *packed, _one(ranks[order], pa.int32()), _one(dfs[order], pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, ["block", "ids", "ends", "postings", "codes", "tf", "ranks", "dfs"])


def _ranked_vectors(batches, total: int) -> Iterator[tuple]:
    """(block, ids, ends, ranks, weights) of the documents of stored blocks: unit vectors, rare words first."""
    for batch in batches:
        for i in range(batch.num_rows):
            one, n = batch.slice(i, 1), batch.column("postings")[i].as_py()
            ids, ends, ranks, dfs = (one.column(c).flatten() for c in ("ids", "ends", "ranks", "dfs"))
            step, tf = (_unpacked(one.column(c)[0].as_py(), n) for c in ("codes", "tf"))
            code = np.cumsum(step.astype(np.uint32), dtype=np.uint32)
            row, w = np.repeat(np.arange(len(ids)), np.diff(ends.to_numpy(), prepend=0)), tf * np.log((total + 1.0) / (dfs.to_numpy() + 1.0))[code]
            keep = (w > 0) & ids.is_valid().to_numpy(zero_copy_only=False)[row]
            row, code, w = row[keep], code[keep], w[keep]
            norm = np.sqrt(np.bincount(row, w * w, len(ids)))
            yield batch.column("block")[i].as_py(), ids.fill_null(0).to_numpy(), np.cumsum(np.bincount(row, minlength=len(ids))), ranks.to_numpy()[code].astype(np.int64), w / norm[row]


def tfidf_cosine_join(df: DataFrame, threshold: float, id_col: str = "doc_id", text_col: str = "text", block_terms: int = setjoin.WEIGHTED_TERMS) -> DataFrame:
    """``cosine_join`` of the vectors of ``tfidf``: documents stay in packed blocks, and only ranks of words come back to them."""
    blocks, words = _blocks(df, id_col, text_col)
    order = setjoin.ranked(words.groupBy("term").agg(F.sum("n").alias("df")))
    found = words.select("block", "pos", "term").join(order, "term").groupBy("block").agg(F.sort_array(F.collect_list(F.struct("pos", "df", "rank"))).alias("d"))
    found = found.select("block", F.transform("d", lambda x: x["df"]).alias("dfs"), F.transform("d", lambda x: x["rank"]).alias("ranks"))
    stored, total = materialise(blocks.drop("n", "terms").join(found, "block").mapInArrow(_ordered, RANKED), "blocks"), df.count()
    return setjoin.cosine_self_join(stored, lambda it: _ranked_vectors(it, total), threshold, block_terms=block_terms)


def vector_rows(vectors: DataFrame) -> DataFrame:
    """(obj_id, term, w) of (obj_id, terms, weights)."""
    return vectors.select("obj_id", F.explode(F.arrays_zip("terms", "weights")).alias("x")).select("obj_id", F.col("x.terms").alias("term"), F.col("x.weights").alias("w"))


def pack(rows: DataFrame) -> DataFrame:
    """(obj_id, terms, weights) of (obj_id, term, w)."""
    cells = F.collect_list(F.struct("term", F.col("w").cast("double").alias("w"))).alias("cells")
    packed = rows.where("obj_id is not null").groupBy(F.col("obj_id").cast("long").alias("obj_id")).agg(cells)
    return packed.select("obj_id", F.col("cells.term").alias("terms"), F.col("cells.w").alias("weights"))


def cosine_prefix(rows: DataFrame, threshold: float) -> DataFrame:
    """obj_id, term, w, rest of unit vectors, without the tail of common terms that stays under the threshold with any vector.

    ``rest`` is the norm of the vector from this term on, in the order rare first. A tail's product with
    any unit vector is at most its own norm, and at most the sum of its weights times each term's largest.
    """
    most = rows.groupBy("term").agg(F.max("w").alias("max_w"), F.count(F.lit(1)).alias("n_objs"))
    tail = Window.partitionBy("obj_id").orderBy(F.desc("n_objs"), F.desc("term")).rowsBetween(Window.unboundedPreceding, 0)
    bounded = rows.join(most, "term").select("obj_id", "term", "w", F.sum(F.col("w") * F.col("max_w")).over(tail).alias("bound"), F.sqrt(F.sum(F.col("w") * F.col("w")).over(tail)).alias("rest"))
    return bounded.where(F.least("bound", "rest") >= threshold - 1e-9).select("obj_id", "term", "w", "rest")


def cosine_candidates(rows: DataFrame, threshold: float, share: float = 0.8) -> DataFrame:
    """l_id < r_id of the pairs that may be within the threshold.

    In the order rare first, the product of two vectors' norms from a common term on bounds what they
    share from there. Common terms at which it stands at ``share`` of the threshold or above are all in
    both prefixes and come before the pair's other common terms; their products are added up, and
    what is left out is under the product of the norms after the last of them, and under ``share``
    of the threshold.
    """
    low = share * threshold
    light = materialise(cosine_prefix(rows, low), "prefixes")
    a, b = (light.select("term", F.col("obj_id").alias(f"{x}_id"), F.col("w").alias(f"{x}_w"), F.col("rest").alias(f"{x}_rest")) for x in "lr")
    near = (F.col("l_id") < F.col("r_id")) & (F.col("l_rest") * F.col("r_rest") >= low - 1e-9)
    after = [F.greatest(F.col(f"{x}_rest") * F.col(f"{x}_rest") - F.col(f"{x}_w") * F.col(f"{x}_w"), F.lit(0.0)) for x in "lr"]
    seen = a.join(b, "term").where(near).groupBy("l_id", "r_id").agg(F.sum(F.col("l_w") * F.col("r_w")).alias("part"), F.sqrt(F.min(after[0] * after[1])).alias("left"))
    return seen.where(F.col("part") + F.least("left", F.lit(low)) >= threshold - 1e-9).select("l_id", "r_id")


def _opened(batches) -> Iterator[tuple]:
    """(block, ids, ends, ranks, weights) of stored vectors."""
    for batch in batches:
        block, ranks = batch.column("block").to_numpy(), batch.column("ranks")
        ends = np.cumsum(pc.list_value_length(ranks).to_numpy(zero_copy_only=False).astype(np.int64))
        ids, ranks, weights = batch.column("obj_id").to_numpy(), ranks.flatten().to_numpy().astype(np.int64), batch.column("weights").flatten().to_numpy()
        for b in np.unique(block):
            mine = block == b
            cell = np.repeat(mine, np.diff(ends, prepend=0))
            yield b, ids[mine], np.cumsum(np.diff(ends, prepend=0)[mine]), ranks[cell], weights[cell]


def cosine_join(rows: DataFrame, threshold: float, block_terms: int = setjoin.WEIGHTED_TERMS) -> DataFrame:
    """l_id, r_id, sim > threshold of unit sparse vectors (obj_id, term, w): prefixes find, the full dot product decides, both in the task."""
    rows = materialise(rows.select(F.col("obj_id").cast("long").alias("obj_id"), "term", F.col("w").cast("double").alias("w")).where("obj_id is not null"), "weights")
    ranks = rows.join(setjoin.ranked(term_order(rows)).select("term", "rank"), "term")
    packed = ranks.groupBy("obj_id").agg(F.sort_array(F.collect_list(F.struct("rank", "w"))).alias("d"))
    ways = F.lit(max(1, -(-rows.count() * 4 // block_terms)))
    packed = packed.select(F.pmod(F.xxhash64("obj_id"), ways).alias("block"), "obj_id", F.size("d").alias("postings"), F.col("d.rank").alias("ranks"), F.col("d.w").alias("weights"))
    return setjoin.cosine_self_join(materialise(packed, "vectors"), _opened, threshold, block_terms=block_terms)


def _ranked(found: DataFrame, k: int) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("sim", 9)), "obj_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k)


def cosine_search(rows: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """query_id, obj_id, sim, rank over postings of the queries' terms; both tables have (obj_id, term, w)."""
    return nearest_vectors(materialise(pack(rows), "packed"), pack(queries), k)


def nearest_vectors(vectors: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """``cosine_search`` of vectors (obj_id, terms, weights)."""
    return _ranked(setjoin.nearest(vectors, queries, k), k)


def _largest(batches) -> Iterator[pa.RecordBatch]:
    """(term, max_w, n_objs) of each batch of vectors."""
    for batch in batches:
        coded, w = batch.column("terms").flatten().dictionary_encode(), batch.column("weights").flatten().to_numpy()
        code, most = coded.indices.to_numpy(), np.full(len(coded.dictionary), -np.inf)
        np.maximum.at(most, code, w)
        yield pa.RecordBatch.from_arrays([coded.dictionary, pa.array(most), pa.array(np.bincount(code, minlength=len(most)))], ["term", "max_w", "n_objs"])


def _query_terms(vectors: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, term, wq, n_objs, rest, bound: the queries' terms with their posting lengths; both tables have (obj_id, terms, weights).

    ``rest`` is the norm of the query from this term on, rare first, and ``bound`` what those terms
    can add to any object: at most ``rest``, and at most the weights times each term's largest.
    """
    q = vector_rows(queries).select(F.col("obj_id").alias("query_id"), "term", F.col("w").alias("wq"))
    most = vectors.select("terms", "weights").mapInArrow(_largest, f"term {vectors.schema['terms'].dataType.elementType.simpleString()}, max_w double, n_objs long").groupBy("term").agg(F.max("max_w").alias("max_w"), F.sum("n_objs").alias("n_objs"))
    tail = Window.partitionBy("query_id").orderBy(F.desc("n_objs"), F.desc("term")).rowsBetween(Window.unboundedPreceding, 0)
    rest = F.sqrt(F.sum(F.col("wq") * F.col("wq")).over(tail))
    return q.join(most, "term").select("query_id", "term", "wq", "n_objs", rest.alias("rest"), F.least(rest, F.sum(F.col("wq") * F.col("max_w")).over(tail)).alias("bound"))


def early_stop_terms(vectors: DataFrame, queries: DataFrame, k: int, share: float = 0.5) -> DataFrame:
    """The queries' terms with ``floor``, the sum that the k best objects reach, and ``read``.

    Both tables have (obj_id, terms, weights). The first pass adds up rare terms only, down to where a query's remaining norm is
    under ``share``. Weights are positive, so its k-th best sum is a floor of the k-th best similarity. The common terms that
    together stay under the floor cannot bring an object in and are not ``read``. Floor 0
    where fewer than ``k`` objects were met.
    """
    terms = materialise(_query_terms(vectors, queries), "terms")
    rare = pack(terms.where(F.col("rest") >= share).select(F.col("query_id").alias("obj_id"), "term", F.col("wq").alias("w")))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("sim"), "obj_id"))
    floor = setjoin.nearest(vectors, rare, k).withColumn("r", rank).where(F.col("r") == k).select("query_id", F.col("sim").alias("floor"))
    found = terms.join(floor, "query_id", "left").withColumn("floor", F.coalesce("floor", F.lit(0.0)))
    return found.withColumn("read", F.col("bound") >= F.col("floor") - 1e-8)


def cosine_search_early(rows: DataFrame, queries: DataFrame, k: int, share: float = 0.5) -> DataFrame:
    """The same rows as ``cosine_search`` without accumulating the postings of common terms that cannot matter."""
    return nearest_vectors_early(materialise(pack(rows), "packed"), pack(queries), k, share)


def nearest_vectors_early(vectors: DataFrame, queries: DataFrame, k: int, share: float = 0.5) -> DataFrame:
    """``cosine_search_early`` of vectors (obj_id, terms, weights).

    Objects are met through the terms to be read; those whose sum and the bound of the rest reach
    the floor are finished with their own remaining weights, in the same task.
    """
    terms = materialise(early_stop_terms(vectors, queries, k, share), "terms")
    cells = [F.collect_list(F.when(test, F.struct("term", "wq"))).alias(name) for name, test in (("soon", F.col("read")), ("late", ~F.col("read")))]
    asked = terms.groupBy(F.col("query_id").alias("obj_id")).agg(F.max("floor").alias("floor"), F.coalesce(F.max(F.expr("CASE WHEN NOT read THEN bound END")), F.lit(0.0)).alias("skipped"), *cells)
    parts = [F.col(c).alias(name) for c, name in (("soon.term", "terms"), ("soon.wq", "weights"), ("late.term", "late_terms"), ("late.wq", "late_weights"))]
    return nearest_vectors(vectors, asked.select("obj_id", "floor", "skipped", *parts), k)


def weighted_jaccard_join(rows: DataFrame, threshold: float) -> DataFrame:
    """l_id, r_id, sim: sum of minima over sum of maxima, above the threshold; weights are positive."""
    return setjoin.weighted_self_join(rows, threshold)
