"""Text blocks and vectorised hashing that the corpus operators share.

A *block* is a run of whole documents with about ``max_bytes`` of text (one longer
document is a block of its own). Words are maximal runs of bytes outside
``\\x20 \\x09-\\x0D``. Hashes are 64-bit sums of random byte (or word) weights times
powers of an odd base, computed with wrap-around prefix sums, then mixed; a hash
depends on content only, never on the place.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import zstandard
from pyspark import TaskContext

from hdvec.plans.scratch import join_hot, materialise, scratch_path, shared_dir

__all__ = ["join_hot", "materialise", "scratch_path", "shared_dir", "blocks", "words", "gram_hashes", "mix", "pack", "unpack"]

BLOCK_BYTES = 2 << 20
HASH_BLOCK = 1 << 19
U = np.uint64
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
_rng = np.random.default_rng(20240607)
WEIGHTS = _rng.integers(1, 1 << 63, (2, 256), dtype=np.uint64) | U(1)
BASES = [0x9E3779B97F4A7C1B, 0xC2B2AE3D27D4EB53]
GRAM_BASES = [0xD6E8FEB86659FD93, 0xA0761D6478BD642B]
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**0..n and the inverses, modulo 2**64."""
    have = _powers.get(base)
    if have is None or len(have[0]) <= n:
        size = max(n + 1, 4096)
        up, down = np.full(size, base, U), np.full(size, pow(base, -1, 1 << 64), U)
        up[0] = down[0] = 1
        have = _powers[base] = (np.multiply.accumulate(up), np.multiply.accumulate(down))
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every input bit."""
    x = (x ^ (x >> U(33))) * U(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> U(33))) * U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U(33))


def spans(buf: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Start and end offsets of the words of ``buf``."""
    blank = np.ones(len(buf) + 2, bool)
    blank[1:-1] = SPACE[np.frombuffer(buf, np.uint8)]
    return np.flatnonzero(blank[:-1] & ~blank[1:]), np.flatnonzero(~blank[:-1] & blank[1:])


def words(buf: bytes, seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, start, end) of each word; works through ``buf`` in pieces that end between words."""
    start, end = spans(buf)
    out = np.empty(len(start), U)
    data, i = np.frombuffer(buf, np.uint8), 0
    while i < len(start):
        j = max(i + 1, int(np.searchsorted(end, start[i] + HASH_BLOCK, "right")))
        lo, hi = int(start[i]), int(end[j - 1])
        up, down = powers(BASES[seed], hi - lo)
        sums = np.zeros(hi - lo + 1, U)
        np.cumsum(WEIGHTS[seed][data[lo:hi]] * up[: hi - lo], out=sums[1:])
        s, e = start[i:j] - lo, end[i:j] - lo
        out[i:j] = mix((sums[e] - sums[s]) * down[s] + (e - s).astype(U))
        i = j
    return out, start, end


def gram_hashes(h: np.ndarray, n: int, seed: int = 0) -> np.ndarray:
    """Hash of every run of ``n`` consecutive entries of ``h``; length ``len(h) - n + 1`` or 0."""
    if len(h) < n:
        return np.empty(0, U)
    out, step = np.empty(len(h) - n + 1, U), HASH_BLOCK
    for i in range(0, len(out), step):
        part = h[i : i + step + n - 1]
        up, down = powers(GRAM_BASES[seed], len(part))
        sums = np.zeros(len(part) + 1, U)
        np.cumsum(part * up[: len(part)], out=sums[1:])
        k = len(part) - n + 1
        out[i : i + k] = mix((sums[n:] - sums[:k]) * down[:k] + U(n))
    return out


def blocks(batches, max_bytes: int = BLOCK_BYTES) -> Iterator[tuple[int, list, list[bytes]]]:
    """Cut Arrow batches of (id, text as binary) into (block id, ids, texts); null text is empty.

    Block ids are unique over partitions and equal when a task runs again.
    """
    base, seq = TaskContext.get().partitionId() << 32, 0
    ids, texts, size = [], [], 0
    for batch in batches:
        for key, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            text = text.as_py() or b""
            if texts and size + len(text) > max_bytes:
                yield base + seq, ids, texts
                ids, texts, size, seq = [], [], 0, seq + 1
            ids.append(key)
            texts.append(text)
            size += len(text) + 1
    if texts:
        yield base + seq, ids, texts


def joined(texts: list[bytes]) -> tuple[bytes, np.ndarray]:
    """Texts with a line feed between, and the offset at which each starts (one more at the end)."""
    at = np.zeros(len(texts) + 1, np.int64)
    np.cumsum([len(t) + 1 for t in texts], out=at[1:])
    return b"\n".join(texts), at


def pack(a: np.ndarray) -> bytes:
    """Compress an integer array by byte planes."""
    raw = np.ascontiguousarray(np.ascontiguousarray(a).view(np.uint8).reshape(len(a), a.itemsize).T)
    return zstandard.ZstdCompressor(level=1).compress(raw.tobytes())


def unpack(b: bytes, dtype) -> np.ndarray:
    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(b), np.uint8)
    width = np.dtype(dtype).itemsize
    return np.ascontiguousarray(raw.reshape(width, len(raw) // width).T).view(dtype).reshape(-1)
