"""Stupid-backoff language model scores of a corpus under its own n-gram counts.

n-grams of 0 to ``order`` words (the empty one counts all words) are counted per block,
and the block's sorted distinct n-gram hashes go to count-table partitions by hash range.
A partition adds up the counts of all blocks and joins them back to the n-grams that each
block sent, in order. The block then scores its words and sums per document:

    S(w | context) = count(context w) / count(context)   if that n-gram occurs min_count times
                     alpha * S(w | context without its first word)   otherwise,
    S(w) = count(w) / words in the corpus.

``lm_scores`` counts and scores a corpus in one exchange of packed keys; ``count_table`` gives
the counts as rows, and ``score_against`` joins the n-grams of other documents to them.

Hashes are 56 bits, delta-coded; a frequent n-gram is one entry per block. The tables grow
with the corpus and stay partitioned. Words are compared after lower-casing A-Z.

Special inputs: null and blank texts have no words, score 0 and a null mean; repeated rows
count each time; null ids are kept; an empty table gives no rows; other columns are
ignored; a text longer than a block is a block of its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import blocks, gram_hashes, join_hot, joined, materialise, pack, unpack, words

ORDER, ALPHA, MIN_COUNT = 3, 0.4, 2
BUCKET_BYTES, BLOCK = 8 << 20, 4 << 20
U = np.uint64


def ngrams(texts: list[bytes], order: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """(document of each word, per n the 56-bit hash of the n-gram that ends at each word, 0 where none does)."""
    buf, at = joined(texts)
    h, start, _ = words(buf.lower())
    doc = np.searchsorted(at, start, "right") - 1
    out = []
    for n in range(1, order + 1):
        keys = np.zeros(len(h), U)
        g = gram_hashes(h, n) >> U(8)
        keys[n - 1 :] = np.where(doc[n - 1 :] == doc[: len(g)], np.maximum(g, U(1)), U(0)) if len(g) else 0
        out.append(keys)
    return doc, out


def _distinct(keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    flat = np.concatenate(keys)
    k, c = np.unique(flat[flat > 0], return_counts=True)
    return np.concatenate([np.zeros(1, U), k]), np.concatenate([[len(keys[0])], c])


KEYS_DDL, KEYS = "bucket int, block long, keys binary, counts binary", pa.schema([("bucket", pa.int32()), ("block", pa.int64()), ("keys", pa.binary()), ("counts", pa.binary())])
HEAD_DDL, HEAD = "block long, ids array<long>, sizes array<long>, body binary", pa.schema([("block", pa.int64()), ("ids", pa.list_(pa.int64())), ("sizes", pa.list_(pa.int64())), ("body", pa.binary())])


def _keys(batches, order: int, buckets: int, max_bytes: int) -> Iterator[pa.RecordBatch]:
    edges = (np.arange(1, buckets, dtype=np.float64) / buckets * 2.0**56).astype(U)
    for block, _, texts in blocks(batches, max_bytes):
        keys, counts = _distinct(ngrams(texts, order)[1])
        cuts = np.concatenate([[0], np.searchsorted(keys, edges), [len(keys)]])
        rows = []
        for b in np.flatnonzero(np.diff(cuts)):
            part = keys[cuts[b] : cuts[b + 1]]
            rows.append((int(b), block, pack(np.diff(part, prepend=U(0))), pack(counts[cuts[b] : cuts[b + 1]].astype(np.uint32))))
        yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows), KEYS.types)], schema=KEYS)


def _heads(batches, max_bytes: int) -> Iterator[pa.RecordBatch]:
    press = zstandard.ZstdCompressor(level=3).compress
    for block, ids, texts in blocks(batches, max_bytes):
        yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((block, ids, [len(t) for t in texts], press(b"".join(texts))), HEAD.types)], schema=HEAD)


def _count(group: pa.Table) -> pa.Table:
    """One partition of the count table: totals of all blocks, given back per block in its order."""
    blocks_, parts = group.column("block").to_pylist(), [np.cumsum(unpack(k, U)) for k in group.column("keys").to_pylist()]
    counts = np.concatenate([unpack(c, np.uint32) for c in group.column("counts").to_pylist()])
    _, place = np.unique(np.concatenate(parts), return_inverse=True)
    totals = np.bincount(place, weights=counts).astype(np.int64)
    ends = np.cumsum([len(p) for p in parts])
    out = [pack(totals[place[e - len(p) : e]]) for p, e in zip(parts, ends)]
    return pa.table({"block": pa.array(blocks_, pa.int64()), "bucket": group.column("bucket"), "totals": pa.array(out, pa.binary())})


def _score(group: pa.Table, order: int, alpha: float, min_count: int) -> pa.Table:
    rows = sorted(zip(*(group.column(c).to_pylist() for c in ("bucket", "totals", "ids", "sizes", "body"))), key=lambda r: r[0])
    _, _, ids, sizes, body = rows[0]
    total = np.concatenate([unpack(r[1], np.int64) for r in rows[1:]])
    raw, at = zstandard.ZstdDecompressor().decompress(body), np.concatenate([[0], np.cumsum(sizes)])
    doc, keys = ngrams([raw[a:b] for a, b in zip(at[:-1], at[1:])], order)
    known = _distinct(keys)[0]
    if len(known) != len(total):
        raise ValueError("the two readings of the documents differ; pass a stored table")
    counts = [np.where(k > 0, total[np.searchsorted(known, k)], 0) for k in keys]
    with np.errstate(divide="ignore", invalid="ignore"):
        score, used = counts[0] / total[0], np.ones(len(doc), np.int64)
        possible = np.ones(len(doc), np.int64)
        for n in range(2, order + 1):
            there, c = keys[n - 1] > 0, counts[n - 1]
            context = np.concatenate([[1], counts[n - 2][:-1]]) if len(doc) else counts[n - 2]
            good = there & (c >= min_count)
            score = np.where(good, c / context, np.where(there, alpha * score, score))
            used, possible = np.where(good, n, used), np.where(there, n, possible)
    n_docs = len(ids)
    n_words = np.bincount(doc, minlength=n_docs)
    logs = np.bincount(doc, weights=np.log(score), minlength=n_docs)
    backed = np.bincount(doc, weights=used < possible, minlength=n_docs).astype(np.int64)
    return pa.table({"doc_id": pa.array(ids, pa.int64()), "n_words": pa.array(n_words, pa.int64()), "n_backoff": pa.array(backed, pa.int64()), "log_score": pa.array(logs, pa.float64())})


def _table(group: pa.Table) -> pa.Table:
    """One partition of the count table, in hash order."""
    keys = np.concatenate([np.cumsum(unpack(k, U)) for k in group.column("keys").to_pylist()])
    counts = np.concatenate([unpack(c, np.uint32) for c in group.column("counts").to_pylist()])
    known, place = np.unique(keys, return_inverse=True)
    return pa.table({"h": pa.array(known.view(np.int64)), "n": pa.array(np.bincount(place, weights=counts).astype(np.int64), pa.int64())})


def count_table(docs: DataFrame, text_col: str = "text", order: int = ORDER, block_bytes: int = BLOCK) -> DataFrame:
    """(h, n): occurrences of every n-gram of 1 to ``order`` words by its 56-bit hash; h = 0 counts all words."""
    docs = docs.select(F.lit(0).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(16, -(-size // BUCKET_BYTES))
    return docs.mapInArrow(lambda it: _keys(it, order, buckets, block_bytes), KEYS_DDL).groupBy("bucket").applyInArrow(_table, "h long, n long")


def _exploded(batches, order: int) -> Iterator[pa.RecordBatch]:
    """A row for every n-gram: (row, place, size, gram hash, context hash); texts without words give none."""
    for _, rows, texts in blocks(batches):
        doc, keys = ngrams(texts, order)
        for n, k in enumerate(keys, 1):
            at = np.flatnonzero(k)
            context = keys[n - 2][at - 1] if n > 1 else np.zeros(len(at), U)
            yield pa.RecordBatch.from_arrays([pa.array(np.array(rows, np.int64)[doc[at]]), pa.array(at), pa.array(np.full(len(at), n)), pa.array(k[at].view(np.int64)), pa.array(context.view(np.int64))], ["row", "place", "size", "h", "context"])


def score_against(docs: DataFrame, counts: DataFrame, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER, alpha: float = ALPHA, min_count: int = MIN_COUNT) -> DataFrame:
    """doc_id, n_words, n_backoff, log_score, mean_log of ``docs`` under a stored count table (h, n) of any corpus.

    The n-grams as rows, joined to their counts and their contexts', summed per document. Words
    that the corpus lacks count as found once. A row per n-gram moves, so this is for documents
    that are few against the corpus; ``lm_scores`` scores a corpus under its own counts.
    """
    docs = materialise(docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text")), "scored")
    grams = materialise(docs.select("row", "text").mapInArrow(lambda it: _exploded(it, order), "row long, place long, size long, h long, context long"), "ngrams")
    need = grams.groupBy("h").agg(F.count(F.lit(1)).alias("uses")).unionByName(grams.groupBy(F.col("context").alias("h")).agg(F.count(F.lit(1)).alias("uses")))
    need = need.groupBy("h").agg(F.sum("uses").alias("uses"))
    known = materialise(need.join(counts, "h", "left").select("h", F.coalesce("n", F.lit(0)).alias("n"), "uses"), "counts")
    both = materialise(join_hot(grams, known, ["h"], "uses").drop("uses"), "counted")
    both = join_hot(both, known.toDF("context", "total", "uses"), ["context"], "uses")
    good = (F.col("size") == 1) | (F.col("n") >= min_count)
    best = both.groupBy("row", "place").agg(F.max("size").alias("most"), F.max(F.when(good, F.struct("size", "n", "total"))).alias("b"))
    value = F.pow(F.lit(alpha), F.col("most") - F.col("b.size")) * F.greatest("b.n", F.lit(1)) / F.greatest("b.total", F.lit(1))
    sums = best.groupBy("row").agg(F.count(F.lit(1)).alias("n_words"), F.sum((F.col("b.size") < F.col("most")).cast("long")).alias("n_backoff"), F.sum(F.log(value)).alias("log_score"))
    out = docs.select("row", "doc_id").join(sums, "row", "left").select("doc_id", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("n_words", "n_backoff")], F.coalesce("log_score", F.lit(0.0)).alias("log_score"))
    return out.withColumn("mean_log", F.try_divide("log_score", "n_words"))


def lm_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER, alpha: float = ALPHA, min_count: int = MIN_COUNT, block_bytes: int = BLOCK) -> DataFrame:
    """doc_id, n_words, n_backoff (words scored at a lower order), log_score, mean_log per document."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(16, -(-size // BUCKET_BYTES))
    heads = docs.mapInArrow(lambda it: _heads(it, block_bytes), HEAD_DDL).withColumn("bucket", F.lit(-1))
    keys = docs.mapInArrow(lambda it: _keys(it, order, buckets, block_bytes), KEYS_DDL)
    totals = keys.groupBy("bucket").applyInArrow(_count, "block long, bucket int, totals binary")
    both = heads.unionByName(totals, allowMissingColumns=True)
    scored = both.groupBy("block").applyInArrow(lambda g: _score(g, order, alpha, min_count), "doc_id long, n_words long, n_backoff long, log_score double")
    return scored.withColumn("mean_log", F.try_divide("log_score", "n_words"))
