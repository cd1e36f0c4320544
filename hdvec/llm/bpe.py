"""Byte-level BPE encoding and decoding with one encoding per distinct word.

1. Each block of documents is split into pre-tokens. The block's distinct words go to
   buckets by hash; the word index at every position stays in one packed column.
2. A bucket sees each of its words from all blocks, encodes it once, and answers every
   block with the ids of the words that the block sent, in the order sent.
3. The block's answers and its position column meet; ids are put in place by position.
   Decoding looks the ids up in the token-byte table (its size is the vocabulary's).

What moves is the words that are distinct inside a block, their ids, and a packed
position column - less than the text. A frequent word is one entry per block. The
documents are read once for words and once for positions, which costs less than keeping
the pre-tokens, so they must be a stored table; a difference between the readings raises.

Special inputs: null and empty texts have no tokens (digests of nothing); repeated rows
and repeated or null ids give a row each; a text longer than a block is a block of its
own; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import blocks, pack, unpack

BUCKET_BYTES = 8 << 20
CACHE_WORDS = 1 << 18


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


def n_buckets(docs: DataFrame, text_col: str, bucket_bytes: int = BUCKET_BYTES) -> int:
    """Buckets of about ``bucket_bytes`` of text each."""
    size = docs.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    return max(16, -(-size // bucket_bytes))


def _split(batches, pattern: str, buckets: int) -> Iterator[tuple[int, list, list[int], np.ndarray, list[bytes], np.ndarray]]:
    """Per block: (block, ids, tokens of each document, word index at every position, words in bucket order, bucket bounds)."""
    import regex

    find = regex.compile(pattern).findall
    for block, ids, texts in blocks(batches):
        index: dict[str, int] = {}
        codes, counts = [], []
        for text in texts:
            tokens = find(text.decode("utf-8", "replace"))
            codes.append(np.fromiter((index.setdefault(t, len(index)) for t in tokens), np.uint32, len(tokens)))
            counts.append(len(tokens))
        coded = [w.encode() for w in index]
        bucket = np.fromiter((xxhash.xxh32_intdigest(w) % buckets for w in coded), np.int64, len(coded))
        order = np.argsort(bucket, kind="stable")
        place = np.empty(len(order), np.uint32)
        place[order] = np.arange(len(order), dtype=np.uint32)
        yield block, ids, counts, place[np.concatenate(codes)], [coded[i] for i in order], np.searchsorted(bucket[order], np.arange(buckets + 1))


def _heads(batches, pattern: str, buckets: int) -> Iterator[pa.RecordBatch]:
    for block, ids, counts, codes, _, _ in _split(batches, pattern, buckets):
        yield _batch([(block, -1, None, None, pack(codes), ids, counts)], ANSWER)


def _words(batches, pattern: str, buckets: int) -> Iterator[pa.RecordBatch]:
    import zstandard

    press = zstandard.ZstdCompressor(level=3).compress
    for block, _, _, _, coded, cuts in _split(batches, pattern, buckets):
        parts = [(int(b), coded[cuts[b] : cuts[b + 1]]) for b in np.flatnonzero(np.diff(cuts))]
        yield _batch([(b, block, press(b"".join(p)), pack(np.array([len(w) for w in p], np.uint32))) for b, p in parts], WORDS)


WORDS = pa.schema([("bucket", pa.int32()), ("block", pa.int64()), ("words", pa.binary()), ("lengths", pa.binary())])
WORDS_DDL = "bucket int, block long, words binary, lengths binary"
ANSWER = pa.schema([("block", pa.int64()), ("bucket", pa.int32()), ("flat", pa.binary()), ("sizes", pa.binary()), ("codes", pa.binary()), ("ids", pa.list_(pa.int64())), ("counts", pa.list_(pa.int64()))])
ANSWER_DDL = "block long, bucket int, flat binary, sizes binary, codes binary, ids array<long>, counts array<long>"


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows) if rows else [()] * len(schema), schema.types)], schema=schema)


def _encode(batches, ranks_path: str, pattern: str) -> Iterator[pa.RecordBatch]:
    import tiktoken
    import zstandard

    encode = tiktoken.Encoding("bytes", pat_str=pattern, mergeable_ranks=load_ranks(ranks_path), special_tokens={})._encode_single_piece
    known: dict[bytes, list[int]] = {}
    for batch in batches:
        out = []
        for bucket, block, text, lengths in zip(*(batch.column(i).to_pylist() for i in range(4))):
            text, ends = zstandard.ZstdDecompressor().decompress(text), np.cumsum(unpack(lengths, np.uint32)).tolist()
            if len(known) > CACHE_WORDS:
                known.clear()
            flat, sizes, lo = [], [], 0
            for hi in ends:
                word = text[lo:hi]
                ids = known.get(word)
                if ids is None:
                    ids = known[word] = encode(word)
                flat += ids
                sizes.append(len(ids))
                lo = hi
            out.append((block, bucket, pack(np.array(flat, np.uint32)), pack(np.array(sizes, np.uint32)), None, None, None))
        yield _batch(out, ANSWER)


def _assemble(group: pa.Table, table: list[bytes], with_ids: bool) -> pa.Table:
    """Ids of one block's documents: each position's word index picks a slice of the answers."""
    rows = sorted(zip(*(group.column(c).to_pylist() for c in ("bucket", "flat", "sizes", "codes", "ids", "counts"))), key=lambda r: r[0])
    head, rest = rows[0], rows[1:]
    flat = np.concatenate([unpack(r[1], np.uint32) for r in rest]) if rest else np.empty(0, np.uint32)
    sizes = np.concatenate([unpack(r[2], np.uint32) for r in rest]).astype(np.int64) if rest else np.empty(0, np.int64)
    codes = unpack(head[3], np.uint32) if rest else np.empty(0, np.uint32)
    if len(sizes) != (int(codes.max()) + 1 if len(codes) else 0):
        raise ValueError("the two readings of the documents differ; pass a stored table")
    first = np.cumsum(sizes) - sizes
    out, lo = [], 0
    for doc, n in zip(head[4], head[5]):
        c = codes[lo : lo + n]
        lo += n
        s = sizes[c]
        at = np.repeat(first[c] - (np.cumsum(s) - s), s) + np.arange(int(s.sum()))
        ids = flat[at]
        raw = b"".join([table[i] for i in ids.tolist()])
        out.append((doc, len(ids), hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest(), hashlib.sha256(raw).hexdigest(), ids.tolist() if with_ids else None, raw.decode("utf-8", "replace") if with_ids else None))
    return pa.Table.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*out), RESULT.types)], schema=RESULT)


RESULT = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string()), ("ids", pa.list_(pa.int32())), ("decoded", pa.string())])
RESULT_DDL = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, ids array<int>, decoded string"


def encode_decode(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, and (``with_ids``) the ids and the decoded text."""
    docs = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("binary").alias("text"))
    buckets = n_buckets(docs, "text")
    heads = docs.mapInArrow(lambda it: _heads(it, pattern, buckets), ANSWER_DDL)
    answers = docs.mapInArrow(lambda it: _words(it, pattern, buckets), WORDS_DDL).repartition("bucket").mapInArrow(lambda it: _encode(it, ranks_path, pattern), ANSWER_DDL)
    ranks = load_ranks(ranks_path)
    table = [b""] * (max(ranks.values()) + 1)
    for token, i in ranks.items():
        table[i] = token
    shared = docs.sparkSession.sparkContext.broadcast(table)
    done = heads.unionByName(answers).groupBy("block").applyInArrow(lambda g: _assemble(g, shared.value, with_ids), RESULT_DDL)
    return done if with_ids else done.drop("ids", "decoded")
