"""Repeated passages, found through a log-structured index of window fingerprints.

Fingerprints. A window of ``window`` words contains ``window - gram + 1`` word grams. Its
anchor is the one with the smallest hash (the first of equals). The anchor depends on the
window's words only, so equal windows have equal anchors, and a window whose anchor occurs
in one document only cannot be repeated elsewhere. About one gram in 21 is an anchor.

Index. Each batch of documents writes its anchors as an immutable run sorted by hash:
(hash, smallest and largest document id that has it, number of documents). A new batch is
merge-joined with the runs; once ``fan_in`` runs stand, the next batch first compacts them
into one. A hash whose two ids differ is shared. A hash is one row per run, however many
documents hold it. An index that outlives a call also keeps its postings and compressed
texts, so later documents are verified against the windows of earlier ones.

Verification. Documents are dealt to blocks by a hash of id and text. Every window with a shared
anchor gets a 96-bit hash of its words; a block sends its distinct window hashes with their
smallest document id to hash-range partitions, delta-coded, and gets back the smallest id
over all blocks. Windows are judged on the input. Texts move once, compressed.

Special inputs: null and blank texts have no words; texts shorter than a window lose
nothing; rows that repeat one doc_id are one document and never repeat each other; null
ids have no order, so such rows lose nothing and take nothing from others; an empty table
gives no rows; other columns are ignored. Texts of any length are worked through whole.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from numpy.lib.stride_tricks import sliding_window_view
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hdvec.llm.common import blocks, gram_hashes, join_hot, joined, materialise, pack, scratch_path, unpack, words

WINDOW, GRAM, BATCHES, FAN_IN = 50, 10, 3, 2
BLOCK_TEXT, BUCKET_TEXT = 4 << 20, 8 << 20
U = np.uint64
SLICE = 1 << 16
EARLIER = np.iinfo(np.int64).min  # stands for the id of a document of an earlier call: smaller than any


def anchors(h: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each gram, index of each window's anchor gram) for one document's word hashes."""
    g = gram_hashes(h, gram)
    n = len(h) - window + 1
    if n <= 0:
        return g, np.empty(0, np.int64)
    view, at = sliding_window_view(g, window - gram + 1), np.empty(n, np.int64)
    for lo in range(0, n, SLICE):
        part = view[lo : lo + SLICE]
        at[lo : lo + len(part)] = part.argmin(axis=1) + np.arange(lo, lo + len(part))
    return g, at


def _documents(texts: list[bytes]) -> Iterator[np.ndarray]:
    """Word hashes of each text, hashed together."""
    buf, at = joined(texts)
    h, start, _ = words(buf)
    cut = np.searchsorted(start, at)
    for i in range(len(texts)):
        yield h[cut[i] : cut[i + 1]]


def _fingerprints(batches, window: int, gram: int) -> Iterator[pa.RecordBatch]:
    for _, rows, texts in blocks(batches):
        owner, block, found = [], [], []
        for row, h in zip(rows, _documents(texts)):
            g, at = anchors(h, window, gram)
            if len(at):
                found.append(np.unique(g[at]).view(np.int64))
                owner += [row["doc_id"]] * len(found[-1])
                block += [row["block"]] * len(found[-1])
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found) if found else [], pa.int64()), pa.array(owner, pa.int64()), pa.array(block, pa.int64())], ["h", "doc_id", "block"])


def fingerprints(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """(h, doc_id, block): the distinct anchors of each document; ``docs`` has doc_id, block, text."""
    return docs.select(F.struct("doc_id", "block").alias("row"), F.col("text").cast("binary")).mapInArrow(lambda it: _fingerprints(it, window, gram), "h long, doc_id long, block long")


def _merged(runs: DataFrame) -> DataFrame:
    return runs.groupBy("h").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("n").alias("n"))


class FingerprintIndex:
    """Sorted immutable runs of (h, lo, hi, n) in one folder of the shared store.

    Beside the runs it keeps, per call of ``substring_dedup`` that it was passed to, the
    postings (h, doc_id, block) in hash order and the compressed texts, from which windows of
    earlier documents are formed again when a later one shares an anchor with them.
    """

    SCHEMA = "h long, lo long, hi long, n long"

    def __init__(self, spark: SparkSession, folder: str | None = None, fan_in: int = FAN_IN):
        self.spark, self.folder, self.fan_in = spark, folder or scratch_path(spark, "index"), fan_in
        self.runs: list[str] = []
        self.calls: list[tuple[str, str]] = []  # folders of postings and of texts
        self.written = 0

    def _write(self, rows: DataFrame) -> str:
        path = f"{self.folder}/run-{self.written:05d}"
        self.written += 1
        rows.sortWithinPartitions("h").write.parquet(path)
        return path

    def read(self) -> DataFrame | None:
        """All runs, one row per hash and run."""
        return self.spark.read.schema(self.SCHEMA).parquet(*self.runs) if self.runs else None

    def add(self, fps: DataFrame) -> DataFrame:
        """Add a batch of (h, doc_id); returns (h, lo, hi, n) of the batch's hashes over batch and history."""
        self.compact()
        run = self._write(fps.groupBy("h").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.count(F.lit(1)).alias("n")))
        new, old = self.spark.read.schema(self.SCHEMA).parquet(run), self.read()
        if old is not None:
            past = _merged(old).toDF("h", "lo0", "hi0", "n0")
            new = new.hint("merge").join(past, "h", "left").select("h", F.least("lo", "lo0").alias("lo"), F.greatest("hi", "hi0").alias("hi"), (F.col("n") + F.coalesce("n0", F.lit(0))).alias("n"))
        self.runs.append(run)
        return new

    def compact(self) -> None:
        """Merge the runs into one, when there are ``fan_in`` or more."""
        if len(self.runs) >= self.fan_in:
            self.runs = [self._write(_merged(self.read()))]


    def remember(self, fps: DataFrame, texts: DataFrame) -> None:
        """Keep a call's postings and compressed texts (block, doc_id, pressed) for later calls."""
        name = f"{self.folder}/call-{len(self.calls):05d}"
        fps.sortWithinPartitions("h").write.parquet(f"{name}/postings")
        texts.write.parquet(f"{name}/texts")
        self.calls.append((f"{name}/postings", f"{name}/texts"))

    def earlier(self, shared: DataFrame) -> tuple[DataFrame, DataFrame] | None:
        """(texts, postings) of earlier calls' documents that have a hash of ``shared`` (h, n), in blocks numbered below zero."""
        found = None
        for k, (postings, texts) in enumerate(self.calls):
            number = (-1 - F.col("block") - F.lit(k << 40)).alias("block")
            rows = materialise(join_hot(self.spark.read.parquet(postings), shared, ["h"], "n").select("block", "doc_id", "h"), "earlier")
            kept = self.spark.read.parquet(texts).join(rows.select("block", "doc_id").distinct(), ["block", "doc_id"], "left_semi")
            both = kept.select(number, "doc_id", "pressed"), rows.select(number, "doc_id", "h")
            found = both if found is None else (found[0].unionByName(both[0]), found[1].unionByName(both[1]))
        return found


class Block:
    """The documents of one block by (doc_id, text), and the windows of theirs that have a shared anchor."""

    def __init__(self, texts: pa.Table, postings: pa.Table, window: int, gram: int):
        plain, shared = zstandard.ZstdDecompressor(), defaultdict(list)
        for key, h in zip(postings.column("doc_id").to_pylist(), postings.column("h").to_pylist()):
            shared[key].append(h)
        pressed = zip(texts.column("doc_id").to_pylist(), texts.column("pressed").to_pylist())
        self.docs = sorted((key, plain.decompress(x)) for key, x in pressed)
        h1, h2, owner, at = [np.empty(0, U)], [np.empty(0, np.uint32)], [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for i, (key, text) in enumerate(self.docs):
            if key in shared:
                a = words(text)[0]
                g, place = anchors(a, window, gram)
                hit = np.flatnonzero(np.isin(g[place].view(np.int64), np.array(shared[key], np.int64)))
                h1.append(gram_hashes(a, window)[hit])
                h2.append((gram_hashes(words(text, 1)[0], window, 1)[hit] >> U(32)).astype(np.uint32))
                owner.append(np.full(len(hit), i))
                at.append(hit)
        self.h1, self.h2, self.owner, self.at = map(np.concatenate, (h1, h2, owner, at))
        self.ids = np.array([k for k, _ in self.docs], np.int64)[self.owner] if self.docs else np.empty(0, np.int64)
        order = np.lexsort((self.ids, self.h2, self.h1))
        first = _first_of_each(self.h1[order], self.h2[order])
        self.group = np.empty(len(order), np.int64)  # of each window: its place among the block's distinct windows
        self.group[order] = np.cumsum(first) - 1
        self.distinct = order[first]  # the one with the smallest id of each


def _first_of_each(h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
    out = np.ones(len(h1), bool)
    out[1:] = (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])
    return out


WINDOWS = pa.schema([("bucket", pa.int32()), ("block", pa.int64()), ("h1", pa.binary()), ("h2", pa.binary()), ("lo", pa.binary())])
WINDOWS_DDL = "bucket int, block long, h1 binary, h2 binary, lo binary"


def _send(texts: pa.Table, postings: pa.Table, window: int, gram: int, buckets: int) -> pa.Table:
    b = Block(texts, postings, window, gram)
    h1, h2, lo = b.h1[b.distinct], b.h2[b.distinct], b.ids[b.distinct]
    if len(texts) and texts.column("block")[0].as_py() < 0:
        lo = np.full(len(lo), EARLIER)
    edges = (np.arange(1, buckets, dtype=np.float64) / buckets * 2.0**56).astype(U) << U(8)
    cuts = np.concatenate([[0], np.searchsorted(h1, edges), [len(h1)]])
    block = texts.column("block")[0].as_py() if len(texts) else None
    rows = [(int(k), block, pack(np.diff(h1[x:y], prepend=U(0))), pack(h2[x:y]), pack(lo[x:y])) for k, x, y in ((k, cuts[k], cuts[k + 1]) for k in np.flatnonzero(np.diff(cuts)))]
    return pa.Table.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows) if rows else [()] * 5, WINDOWS.types)], schema=WINDOWS)


def _smallest(group: pa.Table) -> pa.Table:
    """The smallest id of each window over all blocks, given back per block in its order."""
    h1 = [np.cumsum(unpack(x, U)) for x in group.column("h1").to_pylist()]
    ends = np.cumsum([len(x) for x in h1])
    h1, h2, lo = np.concatenate(h1), np.concatenate([unpack(x, np.uint32) for x in group.column("h2").to_pylist()]), np.concatenate([unpack(x, np.int64) for x in group.column("lo").to_pylist()])
    order = np.lexsort((lo, h2, h1))
    first = np.flatnonzero(_first_of_each(h1[order], h2[order]))
    least = np.empty(len(order), np.int64)
    least[order] = np.repeat(lo[order][first], np.diff(np.append(first, len(order))))
    out = [pack(part) for part in np.split(least, ends[:-1])]
    return pa.table({"block": group.column("block"), "bucket": group.column("bucket"), "lo": pa.array(out, pa.binary())})


def _finish(texts: pa.Table, answers: pa.Table, window: int, gram: int, with_text: bool) -> pa.Table:
    import pyarrow.compute as pc

    b = Block(texts, answers.filter(pc.is_valid(answers.column("h"))), window, gram)
    back = sorted((k, x) for k, x in zip(answers.column("bucket").to_pylist(), answers.column("lo").to_pylist()) if k is not None)
    least = np.concatenate([np.empty(0, np.int64), *(unpack(x, np.int64) for _, x in back)])
    hit = np.flatnonzero(least[b.group] < b.ids)
    starts = defaultdict(list)
    for i, at in zip(b.owner[hit].tolist(), b.at[hit].tolist()):
        starts[i].append(at)
    return _result([(key, *cut(text, starts.get(i), window)) for i, (key, text) in enumerate(b.docs)], with_text)


def cut(text: bytes | None, starts: list[int] | None, window: int) -> tuple[int, int, bytes]:
    """(words, words removed, kept words joined by one space)."""
    w = (text or b"").split()
    if not starts:
        return len(w), 0, b" ".join(w)
    cover = np.zeros(len(w) + 1, np.int64)
    s = np.array(starts, np.int64)
    np.add.at(cover, s, 1)
    np.add.at(cover, s + window, -1)
    gone = np.cumsum(cover)[:-1] > 0
    return len(w), int(gone.sum()), b" ".join([x for x, g in zip(w, gone.tolist()) if not g])


RESULT = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), ("kept", pa.string())])
RESULT_DDL = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept string"


def _result(rows: list[tuple], with_text: bool) -> pa.Table:
    cols = list(zip(*rows)) or [()] * 4
    kept = [x.decode("utf-8", "replace") if with_text else None for x in cols[3]]
    digests = [hashlib.sha256(x).hexdigest() for x in cols[3]]
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip((*cols[:3], digests, kept), RESULT.types)], schema=RESULT)


def _untouched(batches, window: int, with_text: bool) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield from _result([(key, *cut(text.as_py(), None, window)) for key, text in zip(batch.column(0).to_pylist(), batch.column(1))], with_text).to_batches()


def _press(batches) -> Iterator[pa.RecordBatch]:
    press = zstandard.ZstdCompressor(level=3).compress
    for batch in batches:
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([press(x.as_py() or b"") for x in batch.column(2)], pa.binary())], ["block", "doc_id", "pressed"])


def substring_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, gram: int = GRAM, n_batches: int = BATCHES, index: FingerprintIndex | None = None, with_text: bool = True) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, and (``with_text``) the kept text.

    The documents enter the index in ``n_batches`` ranges of doc_id. With an ``index`` that
    earlier calls were given too, every document of an earlier call counts as one with a
    smaller id (also where ids come again), and this call's documents are kept for later ones:
    calls with ascending ids give what one call over all gives.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    named = docs.where("doc_id is not null").withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(max(1, size // BLOCK_TEXT))))
    fps = materialise(fingerprints(named, window, gram), "anchors")
    runs = index or FingerprintIndex(spark)
    first, last = fps.agg(F.min("doc_id"), F.max("doc_id")).first()
    found = None
    if first is not None:
        step = max(1, -(-(last - first + 1) // n_batches))
        for lo in range(first, last + 1, step):
            hits = materialise(runs.add(fps.where((F.col("doc_id") >= lo) & (F.col("doc_id") < lo + step))).where("lo < hi or n > 1").select("h", "n"), "hits")
            found = hits if found is None else found.unionByName(hits)
    if found is None:
        found = spark.createDataFrame([], "h long, n long")
    shared = materialise(found.groupBy("h").agg(F.max("n").alias("n")), "shared")
    postings = materialise(join_hot(fps, shared, ["h"], "n").select("block", "doc_id", "h"), "postings")
    buckets = max(16, -(-size // BUCKET_TEXT))
    pressed = named.select("block", "doc_id", F.col("text").cast("binary")).mapInArrow(_press, "block long, doc_id long, pressed binary")
    texts, senders, seen = pressed.groupBy("block"), pressed.groupBy("block"), postings
    if index is not None:
        earlier = index.earlier(shared)
        index.remember(fps, pressed)
        if earlier is not None:
            senders, seen = pressed.unionByName(earlier[0]).groupBy("block"), postings.unionByName(earlier[1])
    sent = senders.cogroup(seen.groupBy("block")).applyInArrow(lambda a, b: _send(a, b, window, gram, buckets), WINDOWS_DDL)
    least = sent.groupBy("bucket").applyInArrow(_smallest, "block long, bucket int, lo binary").where("block >= 0")
    answers = postings.unionByName(least, allowMissingColumns=True)
    done = texts.cogroup(answers.groupBy("block")).applyInArrow(lambda a, b: _finish(a, b, window, gram, with_text), RESULT_DDL)
    nameless = docs.where("doc_id is null").select("doc_id", F.col("text").cast("binary")).mapInArrow(lambda it: _untouched(it, window, with_text), RESULT_DDL)
    out = done.unionByName(nameless)
    return out if with_text else out.drop("kept")
