"""Benchmark decontamination by greedy string tiling.

Words are lower-cased runs of letters and digits (bytes above 127 count as letters).
Runs of ``seed`` words hashed in one rolling pass meet the benchmark's; a document and an
item that share one are a candidate pair. Tiling then marks the longest match that
overlaps nothing marked, again and again, down to ``seed`` words, so moved and reordered
parts of an item count wherever they stand. ``coverage`` is the marked share of the item.

The benchmark is the small side: up to ``max_shared_bytes`` of its text go to every
executor (the size is measured, not assumed) and documents do not move at all. Beyond
that the same hashes meet in a shuffle join and only candidate pairs are tiled.

Special inputs: null, empty and wordless texts match nothing; an item with fewer than
``seed`` words is matched as one run of all its words; repeated rows give repeated pairs of
the same values; null ids are kept; ties between matches go to the first place in the
item, then in the document; empty tables give no pairs; other columns are ignored.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import blocks, gram_hashes, joined, words

SEED, COVERAGE, MAX_SHARED = 5, 0.6, 64 << 20
LETTERS = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c > 127 else 32 for c in range(256))


def normal(text: bytes | str | None) -> bytes:
    """Lower case, everything but letters and digits turned into spaces."""
    text = text or b""
    text = text.decode("utf-8", "replace") if isinstance(text, bytes) else text
    return text.lower().encode("utf-8", "replace").translate(LETTERS)


def tiles(doc: np.ndarray, item: np.ndarray, hits: list[tuple[int, int]], seed: int) -> list[tuple[int, int, int]]:
    """(place in document, place in item, length) of the tiles; ``hits`` are the places of equal seeds."""
    by_diagonal = defaultdict(list)
    for d, i in hits:
        by_diagonal[d - i].append(i)
    queue = []
    for diagonal, places in by_diagonal.items():
        places.sort()
        lo = hi = None
        for i in places:
            if lo is None or i > hi:
                if lo is not None:
                    queue.append((-(hi - lo - 1 + seed), lo, lo + diagonal))
                lo = i
            hi = i + 1
        queue.append((-(hi - lo - 1 + seed), lo, lo + diagonal))
    heapify(queue)
    item_free, taken, out = np.ones(len(item), bool), set(), []
    while queue and item_free.any():
        n, i, d = heappop(queue)
        n = -n
        free = [item_free[i + k] and d + k not in taken for k in range(n)]
        if all(free):
            out.append((d, i, n))
            item_free[i : i + n] = False
            taken.update(range(d, d + n))
            continue
        k = 0
        while k < n:
            if free[k]:
                e = k
                while e < n and free[e]:
                    e += 1
                if e - k >= seed:
                    heappush(queue, (-(e - k), i + k, d + k))
                k = e
            k += 1
    return out


class Seeds:
    """Sorted seed hashes of the items, with the item and place of each."""

    def __init__(self, items: list[tuple], seed: int):
        self.seed, self.ids, self.words = seed, [], []
        hashes, owner, place = [], [], []
        self.short: dict[int, list[int]] = defaultdict(list)
        for key, text in items:
            h = words(normal(text))[0]
            if not len(h):
                continue
            if len(h) < seed:
                self.short[len(h)].append(len(self.ids))
            g = gram_hashes(h, seed)
            hashes.append(g)
            owner.append(np.full(len(g), len(self.ids)))
            place.append(np.arange(len(g)))
            self.ids.append(key)
            self.words.append(h)
        flat = np.concatenate(hashes) if hashes else np.empty(0, np.uint64)
        order = np.argsort(flat, kind="stable")
        self.hash = flat[order]
        self.owner = np.concatenate(owner)[order] if owner else np.empty(0, np.int64)
        self.place = np.concatenate(place)[order] if place else np.empty(0, np.int64)

    def candidates(self, h: np.ndarray) -> dict[int, list[tuple[int, int]]]:
        """Item number -> places of equal seeds, for a document's word hashes."""
        out: dict[int, list[tuple[int, int]]] = defaultdict(list)
        g = gram_hashes(h, self.seed)
        if len(self.hash) and len(g):
            lo = np.searchsorted(self.hash, g)
            for d in np.flatnonzero(self.hash[np.minimum(lo, len(self.hash) - 1)] == g):
                k = lo[d]
                while k < len(self.hash) and self.hash[k] == g[d]:
                    out[int(self.owner[k])].append((int(d), int(self.place[k])))
                    k += 1
        return out

    def match(self, h: np.ndarray) -> list[tuple]:
        """(item id, coverage, tiles) of every item that shares a seed with the document."""
        out = []
        for n, items in self.short.items():
            grams = gram_hashes(h, n)
            for i in items:
                at = np.flatnonzero(grams == gram_hashes(self.words[i], n)[0])
                if len(at):
                    out.append((self.ids[i], 1.0, [(int(at[0]), 0, n)]))
        for i, hits in self.candidates(h).items():
            found = tiles(h, self.words[i], hits, self.seed)
            out.append((self.ids[i], sum(t[2] for t in found) / len(self.words[i]), found))
        return out


PAIRS_DDL = "doc_id long, item_id long, coverage double, tiles array<struct<doc_word:int,item_word:int,n_words:int>>"
PAIRS = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("coverage", pa.float64()), ("tiles", pa.list_(pa.struct([("doc_word", pa.int32()), ("item_word", pa.int32()), ("n_words", pa.int32())])))])


def _pairs(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows)) or [(), (), (), ()]
    shown = [[{"doc_word": d, "item_word": i, "n_words": n} for d, i, n in t] for t in cols[3]]
    return pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.float64()), pa.array(shown, PAIRS.types[3])], schema=PAIRS)


def _hashed(texts: list[bytes]) -> Iterator[np.ndarray]:
    """Word hashes of each text, hashed together."""
    buf, at = joined([normal(t) for t in texts])
    h, start, _ = words(buf)
    cut = np.searchsorted(start, at)
    for i in range(len(texts)):
        yield h[cut[i] : cut[i + 1]]


def _scan(batches, shared, coverage: float) -> Iterator[pa.RecordBatch]:
    seeds = Seeds(*shared.value)
    for _, ids, texts in blocks(batches):
        yield _pairs([(key, *m) for key, h in zip(ids, _hashed(texts)) for m in seeds.match(h) if m[1] >= coverage])


def _clean(batches, shared, coverage: float) -> Iterator[pa.RecordBatch]:
    """The rows whose column text reaches ``coverage`` of no item."""
    seeds = Seeds(*shared.value)
    for batch in batches:
        keep = []
        column = pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows), batch.column("text").cast(pa.binary())], ["id", "text"])
        for _, _, texts in blocks([column]):
            keep += [all(m[1] < coverage for m in seeds.match(h)) for h in _hashed(texts)]
        yield batch.filter(pa.array(keep, pa.bool_()))


def _seed_rows(batches, seed: int) -> Iterator[pa.RecordBatch]:
    """(id, hash) of every distinct seed, shorter texts as one run."""
    for _, ids, texts in blocks(batches):
        owner, found = [], []
        for key, text in zip(ids, texts):
            h = words(normal(text))[0]
            g = np.unique(np.concatenate([gram_hashes(h, n) for n in range(1, seed + 1)])) if len(h) else np.empty(0, np.uint64)
            owner += [key] * len(g)
            found.append(g.view(np.int64))
        yield pa.RecordBatch.from_arrays([pa.array(owner, pa.int64()), pa.array(np.concatenate(found) if found else [], pa.int64())], ["doc_key", "h"])


def _item_rows(batches, seed: int) -> Iterator[pa.RecordBatch]:
    for _, ids, texts in blocks(batches):
        owner, found = [], []
        for key, text in zip(ids, texts):
            h = words(normal(text))[0]
            g = np.unique(gram_hashes(h, min(seed, len(h)))) if len(h) else np.empty(0, np.uint64)
            owner += [key] * len(g)
            found.append(g.view(np.int64))
        yield pa.RecordBatch.from_arrays([pa.array(owner, pa.int64()), pa.array(np.concatenate(found) if found else [], pa.int64())], ["item_key", "h"])


def _tile_pairs(batches, seed: int, coverage: float) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows, keys = [], []
        for key, doc_id, text, item, passage in zip(*(batch.column(i).to_pylist() for i in range(5))):
            found = [(doc_id, *m) for m in Seeds([(item, passage)], seed).match(words(normal(text))[0]) if m[1] >= coverage]
            rows += found
            keys += [key] * len(found)
        pairs = _pairs(rows)
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), *pairs.columns], ["doc_key", *pairs.schema.names])


def _items(benchmark: DataFrame, item_col: str = "item_id", passage_col: str = "text") -> tuple[DataFrame, int]:
    """The items as (item_id, passage), and their size in bytes."""
    items = benchmark.select(F.col(item_col).cast("long").alias("item_id"), F.col(passage_col).cast("binary").alias("passage"))
    return items, items.agg(F.sum(F.octet_length("passage") + 16)).first()[0] or 0


def _share(items: DataFrame, seed: int):
    rows = [(r[0], bytes(r[1] or b"")) for r in items.collect()]
    return items.sparkSession.sparkContext.broadcast((rows, seed))


def _meet(docs: DataFrame, items: DataFrame, seed: int, coverage: float) -> DataFrame:
    """doc_key and the columns of ``decontaminate``: seeds meet in a shuffle, whole rows by a hash of id and text."""
    docs = docs.select(F.xxhash64("doc_id", "doc").alias("doc_key"), "doc_id", "doc")
    items = items.select(F.xxhash64("item_id", "passage").alias("item_key"), "item_id", "passage")
    left = docs.select("doc_key", "doc").mapInArrow(lambda it: _seed_rows(it, seed), "doc_key long, h long")
    right = items.select("item_key", "passage").mapInArrow(lambda it: _item_rows(it, seed), "item_key long, h long")
    pairs = left.hint("merge").join(right, "h").select("doc_key", "item_key").distinct()
    full = pairs.hint("merge").join(docs, "doc_key").hint("merge").join(items, "item_key")
    return full.select("doc_key", "doc_id", "doc", "item_id", "passage").mapInArrow(lambda it: _tile_pairs(it, seed, coverage), f"doc_key long, {PAIRS_DDL}")


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", passage_col: str = "text", seed: int = SEED, coverage: float = COVERAGE, max_shared_bytes: int = MAX_SHARED) -> DataFrame:
    """doc_id, item_id, coverage, tiles of the pairs whose coverage reaches ``coverage``."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("doc"))
    items, size = _items(benchmark, item_col, passage_col)
    if size <= max_shared_bytes:
        shared = _share(items, seed)
        return docs.mapInArrow(lambda it: _scan(it, shared, coverage), PAIRS_DDL)
    return _meet(docs, items, seed, coverage).drop("doc_key")


def keep_clean(docs: DataFrame, benchmark: DataFrame, seed: int = SEED, coverage: float = COVERAGE, max_shared_bytes: int = MAX_SHARED) -> DataFrame:
    """The rows of ``docs`` that cover no benchmark item.

    Each row is judged by its own text, so rows with null or repeated ids never stand for each other.
    """
    items, size = _items(benchmark)
    if size <= max_shared_bytes:
        shared = _share(items, seed)
        return docs.mapInArrow(lambda it: _clean(it, shared, coverage), docs.schema)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("doc"))
    found = _meet(rows, items, seed, coverage).select(F.col("doc_id").alias("_id"), F.col("doc_key").alias("_key")).distinct()
    key = F.xxhash64(docs["doc_id"].cast("long"), docs["text"].cast("binary"))
    return docs.join(found, docs["doc_id"].eqNullSafe(found["_id"]) & (key == found["_key"]), "left_anti")
