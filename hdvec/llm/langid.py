"""Language identification by a linear-chain conditional random field over words.

A word's features are hashed byte n-grams of the lower-cased word with a boundary mark on
either side (those at a mark are its affixes) and the word itself (lexicon). Labels are the
languages; emission and transition weights are learned together by maximum conditional
likelihood, and forward-backward gives every word a distribution over languages. The
document's language is the one with the largest mean probability; that mean is the score.

Training reads a bounded sample (``SAMPLE_DOCS`` documents, the first ``SAMPLE_CHARS`` characters
of each, chosen by a hash of the id, spread over languages) of rows with a language whose
crc32(doc_id) mod 4 is not 2; one training sequence in four is spliced from two languages,
so the transitions see switches. Texts too short for a training sequence are strung together by
language. Text alone is an input of a prediction.

Forward-backward runs over whole documents of any length: segments of 64 words become
transfer matrices, the matrices are chained per document, and segments are filled in.

Special inputs: null text and text without a letter are ``und`` with score 0; no usable
training row makes every document ``und``; repeated rows give repeated results; null ids
are predicted and not held out; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import re
import sys
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import blocks, words

SAMPLE_DOCS, SAMPLE_CHARS = 800, 20000
BITS, GRAMS, SEGMENT = 17, (2, 3, 4), 64
WORD = re.compile(r"[^\W\d_]+")
PREDICT_BYTES, KNOWN_WORDS, FEATURE_WORDS = 1 << 18, 1 << 17, 4000  # text labelled at once, words whose scores are kept, words whose features are held at once
U = np.uint64


def features(vocabulary: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(feature numbers of all words in a row, where each word's begin; one more at the end)."""
    buf = b" " + b" ".join(vocabulary) + b" "
    h, start, end = words(buf)
    data = np.concatenate([np.frombuffer(buf, np.uint8), np.zeros(4, np.uint8)]).astype(U)
    owner, found = [np.arange(len(h))], [(h >> U(64 - BITS)).astype(np.int64)]
    for n in GRAMS:
        code = np.full(len(buf), U(n))
        for k in range(n):
            code = code * U(257) + data[k : k + len(buf)]
        code = (code * U(0x9E3779B97F4A7C15)) >> U(64 - BITS)
        count = np.maximum(end - start + 3 - n, 0)
        at = np.repeat(start - 1 - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
        owner.append(np.repeat(np.arange(len(h)), count))
        found.append(code[at].astype(np.int64))
    owner_all, all_ = np.concatenate(owner), np.concatenate(found)
    order = np.argsort(owner_all, kind="stable")
    return all_[order], np.searchsorted(owner_all[order], np.arange(len(h) + 1))


def emissions(weights: np.ndarray, vocabulary: list[bytes]) -> np.ndarray:
    """Score of each label for each word."""
    out = np.empty((len(vocabulary), weights.shape[1]))
    for lo in range(0, len(vocabulary), FEATURE_WORDS):
        part = vocabulary[lo : lo + FEATURE_WORDS]
        f, at = features(part)
        out[lo : lo + len(part)] = np.add.reduceat(weights[f], at[:-1], axis=0)
    return out


def train(texts: list[tuple[str, str]], epochs: int = 30, length: int = 32, seed: int = 7) -> dict | None:
    """Model from (text, language) pairs: labels, weights (features x labels), transitions."""
    labels = sorted({lang for _, lang in texts})
    index: dict[bytes, int] = {}
    seqs: dict[int, list[list[int]]] = {i: [] for i in range(len(labels))}
    rest: dict[int, list[int]] = {i: [] for i in range(len(labels))}  # words of texts under ``length`` words, in a row
    for text, lang in texts:
        w, y = [index.setdefault(x.encode(), len(index)) for x in letters(text.lower())], labels.index(lang)
        if len(w) < length:
            rest[y] += w
        seqs[y] += [w[i : i + length] for i in range(0, min(len(w) - length + 1, 20 * length), length)]
    for y, w in rest.items():
        if w and (len(w) >= length or not seqs[y]):
            w = (w * (-(-length // len(w))))[: max(length, len(w))]
            seqs[y] += [w[i : i + length] for i in range(0, len(w) - length + 1, length)]
    rng = np.random.default_rng(seed)
    rows = [(s, [y] * length) for y, group in seqs.items() for s in group]
    if not rows:
        return None
    for _ in range(len(rows) // 4 if len(labels) > 1 else 0):
        (a, ya), (b, yb) = (rows[i] for i in rng.integers(0, len(rows), 2))
        cut = int(rng.integers(1, length))
        rows.append((a[:cut] + b[cut:], ya[:cut] + yb[cut:]))
    x, y = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    f, at = features(list(index))
    owner, n, L = np.repeat(np.arange(len(index)), np.diff(at)), len(rows), len(labels)
    w, a = np.zeros((1 << BITS, L)), np.zeros((L, L))
    gw2, ga2 = np.full_like(w, 1e-6), np.full_like(a, 1e-6)
    gold = np.zeros((len(index), L))
    np.add.at(gold, (x.ravel(), y.ravel()), 1)
    gold_a = np.zeros((L, L))
    np.add.at(gold_a, (y[:, :-1].ravel(), y[:, 1:].ravel()), 1)
    for _ in range(epochs):
        e = np.add.reduceat(w[f], at[:-1], axis=0)[x]
        e, t = np.exp(e - e.max(-1, keepdims=True)), np.exp(a - a.max())
        alpha, beta = np.empty_like(e), np.ones_like(e)
        alpha[:, 0] = e[:, 0] / e[:, 0].sum(-1, keepdims=True)
        for k in range(1, length):
            v = (alpha[:, k - 1] @ t) * e[:, k]
            alpha[:, k] = v / v.sum(-1, keepdims=True)
        for k in range(length - 2, -1, -1):
            v = (e[:, k + 1] * beta[:, k + 1]) @ t.T
            beta[:, k] = v / v.sum(-1, keepdims=True)
        p = alpha * beta
        p /= p.sum(-1, keepdims=True)
        pair = alpha[:, :-1, :, None] * t * (e * beta)[:, 1:, None, :]
        pair /= pair.sum((2, 3), keepdims=True)
        gu = gold - np.stack([np.bincount(x.ravel(), p[..., c].ravel(), len(index)) for c in range(L)], 1)
        g = np.stack([np.bincount(f, gu[owner, c], 1 << BITS) for c in range(L)], 1) / n - 1e-4 * w
        ga = (gold_a - pair.sum((0, 1))) / n - 1e-4 * a
        gw2 += g * g
        ga2 += ga * ga
        w += 0.3 * g / np.sqrt(gw2)
        a += 0.3 * ga / np.sqrt(ga2)
    return {"labels": labels, "weights": w.astype(np.float32), "transitions": a}


def marginals(e: np.ndarray, lengths: np.ndarray, a: np.ndarray) -> np.ndarray:
    """Label probabilities of each word; ``e``: emission scores of the documents' words in a row."""
    L, t = e.shape[1], np.exp(a - a.max())
    e = np.exp(e - e.max(1, keepdims=True))
    first = np.cumsum(lengths) - lengths
    n_segs = -(-lengths // SEGMENT)
    seg_doc = np.repeat(np.arange(len(lengths)), n_segs)
    seg_no = np.arange(int(n_segs.sum())) - np.repeat(np.cumsum(n_segs) - n_segs, n_segs)
    begin = first[seg_doc] + seg_no * SEGMENT
    size = np.minimum(SEGMENT, lengths[seg_doc] - seg_no * SEGMENT)
    order = np.argsort(-size, kind="stable")
    begin, size, back = begin[order], size[order], np.argsort(order)
    alive = [int((size > k).sum()) for k in range(SEGMENT)]  # longer segments stand first
    whole = np.tile(np.eye(L), (len(begin), 1, 1))
    for k in range(SEGMENT):
        m = alive[k]
        if not m:
            break
        v = (whole[:m] @ t) * e[begin[:m] + k][:, None, :]
        whole[:m] = v / v.sum((1, 2), keepdims=True)
    whole = whole[back]
    left, right = np.ones((len(begin), L)), np.ones((len(begin), L))
    at = np.cumsum(n_segs) - n_segs
    by_size = np.argsort(-n_segs, kind="stable")
    counts = n_segs[by_size]
    for k in range(1, int(counts[0]) if len(counts) else 0):
        d = at[by_size[: int((counts > k).sum())]]
        v = (left[d + k - 1][:, None, :] @ whole[d + k - 1])[:, 0]
        left[d + k] = v / v.sum(1, keepdims=True)
    for k in range(int(counts[0]) - 2 if len(counts) else -1, -1, -1):
        d = at[by_size[: int((counts > k + 1).sum())]]
        v = (whole[d + k + 1] @ right[d + k + 1][:, :, None])[..., 0]
        right[d + k] = v / v.sum(1, keepdims=True)
    left, right = left[order], right[order]
    p = np.empty_like(e)
    for k in range(SEGMENT):
        m = alive[k]
        if not m:
            break
        v = (left[:m] @ t) * e[begin[:m] + k]
        left[:m] = v / v.sum(1, keepdims=True)
        p[begin[:m] + k] = left[:m]
    for k in range(SEGMENT - 1, -1, -1):
        m = alive[k]
        if not m:
            continue
        x = begin[:m] + k
        p[x] *= right[:m]
        v = (e[x] * right[:m]) @ t.T
        right[:m] = v / v.sum(1, keepdims=True)
    return p / p.sum(1, keepdims=True)


def letters(text: str) -> list[str]:
    """Runs of letters of any script (Unicode category L); number signs such as a half end a word too."""
    found = WORD.findall(text)
    if "".join(found).isalpha() or not found:
        return found
    return [w for x in found for w in (x if x.isalpha() else "".join(c if c.isalpha() else " " for c in x)).split()]


def label_words(model: dict, texts: list[str]) -> list[list[tuple[str, str, float]]]:
    """(word, language, probability) for each text: labels of code-switched text."""
    out = []
    for text in texts:
        found = letters(text)
        if not found:
            out.append([])
            continue
        p = marginals(emissions(model["weights"], [w.lower().encode() for w in found]), np.array([len(found)]), model["transitions"])
        out.append([(w, model["labels"][i], float(q[i])) for w, i, q in zip(found, p.argmax(1), p)])
    return out


def _predict(batches, shared) -> Iterator[pa.RecordBatch]:
    """Labels a few documents at a time, as all executor cores do so at once; scores of a bounded number of words are kept."""
    model = shared.value
    known: dict[str, int] = {}
    table = np.empty((1 << 12, len(model["labels"]) if model else 1))
    for _, ids, texts in blocks(batches, PREDICT_BYTES):
        langs, scores = ["und"] * len(ids), [0.0] * len(ids)
        found = [letters(t.decode("utf-8", "replace").lower()) for t in texts] if model else []
        keep = [i for i, w in enumerate(found) if w]
        if keep:
            if len(known) > KNOWN_WORDS:
                known = {}
            have = len(known)
            codes = [np.fromiter((known.setdefault(w, len(known)) for w in found[i]), np.int64, len(found[i])) for i in keep]
            if len(known) > have:
                fresh = [w.encode() for w in islice(reversed(known), len(known) - have)][::-1]
                if len(known) > len(table):
                    table = np.concatenate([table[:have], np.empty((len(known), table.shape[1]))])
                table[have : len(known)] = emissions(model["weights"], fresh)
            lengths = np.array([len(c) for c in codes])
            p = marginals(table[np.concatenate(codes)], lengths, model["transitions"])
            mean = np.add.reduceat(p, np.cumsum(lengths) - lengths, axis=0) / lengths[:, None]
            for i, m in zip(keep, mean):
                langs[i], scores[i] = model["labels"][int(m.argmax())], float(min(1.0, m.max()))
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_docs: int = SAMPLE_DOCS) -> dict | None:
    """Model learned from the bounded sample; None if no row can be learned from."""
    usable = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col))
    counts = {r[0]: r[1] for r in usable.groupBy(lang_col).count().collect()}
    if not counts:
        return None
    each = max(1, sample_docs // len(counts))
    key = F.pmod(F.xxhash64(F.col(id_col)), F.lit(1 << 30))
    share = F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, int(min(1.0, 1.3 * (each + 20) / n) * (1 << 30)))])
    rows = usable.where(key < share[F.col(lang_col)]).select(F.left(F.col(text_col).cast("string"), F.lit(SAMPLE_CHARS)), F.col(lang_col), key.alias("k"), F.col(id_col)).collect()
    taken: dict[str, int] = {}
    sample = []
    for text, lang, _, _ in sorted(rows, key=lambda r: (r[2], r[3], r[0])):
        if taken.get(lang, 0) < each:
            taken[lang] = taken.get(lang, 0) + 1
            sample.append((text, lang))
    return train(sample)


def identify(docs: DataFrame, model: dict | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """doc_id, held_out, lang_pred, score for every document; learns a model if none is given."""
    model = model or fit(docs, id_col, text_col, lang_col)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("binary")).mapInArrow(lambda it: _predict(it, shared), "doc_id long, lang_pred string, score double")
    return rows.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def _known(batches, shared) -> Iterator[pa.RecordBatch]:
    waiting, langs = [], []

    def texts():
        for batch in batches:
            waiting.append(batch)
            yield pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows, pa.int64()), batch.column("text").cast(pa.binary())], ["doc_id", "text"])

    for answer in _predict(texts(), shared):
        langs += answer.column("lang_pred").to_pylist()
        while waiting and len(langs) >= waiting[0].num_rows:
            batch = waiting.pop(0)
            yield batch.filter(pa.array([x != "und" for x in langs[: batch.num_rows]], pa.bool_()))
            del langs[: batch.num_rows]


def keep_known(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that have a language (``und`` goes).

    Each row is judged by its own text where it stands, whatever its id, so rows with null or
    repeated ids never stand for each other and nothing is shuffled.
    """
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs))
    return docs.mapInArrow(lambda it: _known(it, shared), docs.schema)
