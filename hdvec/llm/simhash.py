"""Near-duplicates by SimHash fingerprints and anchor-point covering.

The anchors are the codewords of two binary Golay codes on bits 0-22 and 23-45 of a
fingerprint. The code is perfect: every 23-bit block has one codeword within 3 bits. A
fingerprint's home is the pair of its blocks' codewords. One that differs from it in
d1 and d2 bits of the two blocks lies within 3+d1 and 3+d2 of that home, so a fingerprint
visits every anchor with (r1-3)+ + (r2-3)+ <= 2 (about 61 of 2**24 anchors). Homes meet
visitors per anchor and the full 64-bit distance decides; no link within 2 bits is lost.
Only distinct fingerprints take part, so copies never form pairs.

``keep_one`` (the pipeline's stage) also links texts whose sets of five-word shingles have a
Jaccard similarity of at least 4/5, whatever their fingerprints. Such sets meet in the first
n - ceil(4n/5) + 1 members of any order that all sets share, so only those travel; the order
puts shingles that a sample of texts finds often last. Texts that share a member are first
tried against one of them (a star, so a group of copies costs as many pairs as it has texts);
what that joins is one component, and only pairs of different components that the parities of
their sets allow are tried after it. Those pairs are never rows: a bucket names the texts that
have one and what its pairs connect, and texts so connected meet with their whole sets in a
task that compares them. Groups of over ``UNIT`` members are cut into blocks, and every two
blocks meet.
Candidates are verified on whole sets of 64-bit shingle hashes; no component is lost.

Special inputs: null, empty and blank texts have fingerprint zero and are linked like any
other; fewer than three words hash as one sequence; rows that repeat one doc_id are linked
by the text of each; a component of only null ids has a null component_id; an empty table
gives no rows; other columns are ignored. Texts are worked through in pieces.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import blocks, gram_hashes, join_hot, materialise, pack, unpack, words
from hdvec.operators.components import connected_components

GOLAY = 0xAE3  # fixed value: generator polynomial of the binary Golay code of length 23
LENGTH, RADIUS, THRESHOLD = 23, 3, 2
PIECE = 1 << 16
SHINGLE, NUM, DEN = 5, 4, 5  # of the stage: words a shingle, least Jaccard similarity NUM / DEN
SAMPLE, BUCKET_TEXT, MAX_KEYS = 8_000, 4 << 20, 4 << 20
UNIT = 1 << 18  # members of a group of texts, or of a block of it, that meet in a task
U = np.uint64


def fingerprint(text: bytes, n: int = 3, seed: int = 42) -> int:
    """64-bit SimHash of ``n``-word shingles, as a signed integer."""
    from xxhash import xxh64_intdigest

    w = text.lower().split()
    if not w:
        return 0
    n = min(n, len(w))
    buf = b" ".join(w)
    ends = np.cumsum(np.fromiter(map(len, w), np.int64, len(w)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    total, count = len(w) - n + 1, np.zeros(64, np.int64)
    for lo in range(0, total, PIECE):
        hi = min(lo + PIECE, total)
        cut = zip(starts[lo:hi].tolist(), ends[lo + n - 1 : hi + n - 1].tolist())
        h = np.fromiter((xxh64_intdigest(buf[a:b], seed) for a, b in cut), np.uint64, hi - lo)
        bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        count += bits.sum(0, dtype=np.int64)
    value = int(np.packbits(2 * count > total, bitorder="little").view(np.uint64)[0])
    return value - (1 << 64) if value >> 63 else value


def _fingerprints(batches) -> Iterator[pa.RecordBatch]:
    for _, rows, texts in blocks(batches):
        ids, checks = [r["doc_id"] for r in rows], [r["check"] for r in rows]
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(checks, pa.int64()), pa.array([fingerprint(t) for t in texts], pa.int64())], ["doc_id", "check", "fp"])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, check (64-bit hash of the text, to tell rows of one id apart), fp."""
    row = F.struct(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(F.col(text_col)).alias("check"))
    return docs.select(row.alias("row"), F.col(text_col).cast("binary")).mapInArrow(_fingerprints, "doc_id long, check long, fp long")


def syndrome(word: int) -> int:
    for bit in range(LENGTH - 1, 10, -1):
        if word >> bit & 1:
            word ^= GOLAY << (bit - 11)
    return word


def error_patterns() -> list[list[np.ndarray]]:
    """By syndrome: the error patterns of weight up to 3, of weight 4, of weight 5."""
    single = [syndrome(1 << b) for b in range(LENGTH)]
    out = [[[], [], []] for _ in range(1 << 11)]
    for weight in range(RADIUS + THRESHOLD + 1):
        for bits in combinations(range(LENGTH), weight):
            s = e = 0
            for b in bits:
                s ^= single[b]
                e |= 1 << b
            out[s][max(0, weight - RADIUS)].append(e)
    return [[np.array(x, np.int64) for x in row] for row in out]


def _anchors(batches) -> Iterator[pa.RecordBatch]:
    table, single = error_patterns(), np.array([syndrome(1 << b) for b in range(LENGTH)], np.int64)
    shifts, mask = np.arange(LENGTH), (1 << LENGTH) - 1
    for batch in batches:
        fp = batch.column(0).to_numpy()
        parts = [(fp >> (LENGTH * k)) & mask for k in (0, 1)]
        syn = [np.bitwise_xor.reduce(np.where(p[:, None] >> shifts & 1, single, 0), axis=1) for p in parts]
        rows = []
        for a, b, s, t in zip(parts[0].tolist(), parts[1].tolist(), syn[0].tolist(), syn[1].tolist()):
            left, right = [(a ^ x) >> 11 << 12 for x in table[s]], [(b ^ x) >> 11 for x in table[t]]
            rows.append(np.concatenate([np.add.outer(left[i], right[j]).ravel() for i in range(3) for j in range(3 - i)]))
        offsets = np.concatenate([[0], np.cumsum([len(r) for r in rows])])
        flat = np.concatenate(rows) if rows else np.empty(0, np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(flat, pa.int32()))], ["fp", "anchors"])


def close_pairs(fps: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """(src, dst): distinct fingerprints of column fp that differ in 1 to ``threshold`` bits, each pair once."""
    if not 0 <= threshold <= THRESHOLD:
        raise ValueError(f"the anchors are laid out for thresholds up to {THRESHOLD}")
    placed = fps.select("fp").mapInArrow(_anchors, "fp long, anchors array<int>")
    homes = placed.select(F.col("fp").alias("src"), F.col("anchors")[0].alias("anchor"))
    visits = placed.select(F.col("fp").alias("dst"), F.explode("anchors").alias("anchor"))
    near = (F.col("src") < F.col("dst")) & (F.bit_count(F.col("src").bitwiseXOR(F.col("dst"))) <= threshold)
    return homes.hint("merge").join(visits, "anchor").where(near).select("src", "dst")


def shingle_set(text: bytes) -> np.ndarray:
    """Sorted distinct hashes of the text's five-word shingles; a shorter text is one shingle."""
    h = words(text.lower())[0]
    return np.unique(gram_hashes(h, min(SHINGLE, len(h)))) if len(h) else np.empty(0, U)


def _sets(batches) -> Iterator[pa.RecordBatch]:
    for _, keys, texts in blocks(batches):
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array([shingle_set(t).view(np.int64) for t in texts], pa.list_(pa.int64()))], ["key", "value"])


def parities(members: np.ndarray) -> np.ndarray:
    """Whether each part of the hash range holds an odd number of members, as bits; two to four parts a member, at least 128.

    Halves put together by XOR are the parities of half as many parts.
    """
    parts = 1 << max(7, (2 * len(members) - 1).bit_length())
    count = np.bincount((members >> U(32) & U(parts - 1)).astype(np.int64), minlength=parts)
    return np.packbits(count & 1).view(U)


def _sketches(batches) -> Iterator[pa.RecordBatch]:
    """(key, size of the set, its parities)."""
    for _, keys, texts in blocks(batches):
        sets = [shingle_set(t) for t in texts]
        odd = [parities(s).tobytes() for s in sets]
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array([len(s) for s in sets], pa.int32()), pa.array(odd, pa.binary())], ["key", "n", "odd"])


def _members(batches) -> Iterator[pa.RecordBatch]:
    for _, _, texts in blocks(batches):
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([shingle_set(t) for t in texts]).view(np.int64))], ["h"])


def _prefixes(batches, shared, bits: int) -> Iterator[pa.RecordBatch]:
    """Per block of texts and bucket of hashes: (hash, text's key, size of its set, place in its order) of prefix members."""
    often, times = shared.value
    for _, keys, texts in blocks(batches):
        found = []
        for key, text in zip(keys, texts):
            s = shingle_set(text)
            at = np.searchsorted(often, s)
            n, c = len(s), np.where(often[at] == s, times[at], 0)
            order = np.lexsort((s, c))[: n - -(-NUM * n // DEN) + 1 if n else 0]
            found.append((s[order], np.full(len(order), key), np.full(len(order), n, np.int32), np.arange(len(order), dtype=np.int32)))
        h, key, n, place = map(np.concatenate, zip(*found))
        order = np.argsort(h)
        h, key, n, place = h[order], key[order], n[order], place[order]
        bucket = (h >> U(64 - bits)).astype(np.int64)
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(bucket)) + 1, [len(h)]]) if len(h) else np.zeros(1, np.int64)
        parts = list(zip(cuts[:-1], cuts[1:]))
        packed = [[pack(np.diff(h[x:y], prepend=U(0))) for x, y in parts], *[[pack(c[x:y]) for x, y in parts] for c in (key, n, place)]]
        yield pa.RecordBatch.from_arrays([pa.array([int(bucket[x]) for x, _ in parts], pa.int32()), *[pa.array(c, pa.binary()) for c in packed]], ["bucket", "h", "key", "n", "place"])


def _postings(group: pa.Table) -> pa.Table:
    """(h, key, n, place, hub) of the prefix members that several texts of allowed sizes have.

    ``hub``: the text in the middle of the size window, where sizes and places allow the similarity with it.
    """
    h = np.concatenate([np.cumsum(unpack(x, U)) for x in group.column("h").to_pylist()])
    key, n, place = (np.concatenate([unpack(x, t) for x in group.column(c).to_pylist()]) for c, t in (("key", np.int64), ("n", np.int32), ("place", np.int32)))
    order = np.lexsort((key, n, h))
    h, key, n, place = h[order], key[order], n[order], place[order]
    once = np.ones(len(h), bool)
    once[1:] = (h[1:] != h[:-1]) | (key[1:] != key[:-1])
    h, key, n, place = h[once], key[once], n[once].astype(np.int64), place[once].astype(np.int64)
    near = (h[1:] == h[:-1]) & (NUM * n[1:] <= DEN * n[:-1])  # with the next in size; else with none
    keep = np.flatnonzero(np.append(near, False) | np.append(False, near))
    h, key, n, place = h[keep], key[keep], n[keep], place[keep]
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(h.view(np.int64))) + 1, [len(h)]])
    start, end = np.repeat(cuts[:-1], np.diff(cuts)), np.repeat(cuts[1:], np.diff(cuts))  # of each row's window
    for x in np.unique(start[NUM * n > DEN * n[start]]).tolist():
        last, at = int(end[x]), x
        while at < last:
            stop = at + int(np.searchsorted(NUM * n[at:last], DEN * n[at], "right"))
            start[at:stop], end[at:stop] = at, stop
            at = stop
    hub, every = (start + end) // 2, np.arange(len(h))
    star = (hub != every) & _allowed(n, place, hub, every)
    return pa.table({"h": h.view(np.int64), "key": key, "n": n, "place": place, "hub": pa.array(key[hub] if len(h) else key, mask=~star)})


def _allowed(n, place, i, j):
    """Whether sizes and places of a shared member leave room for the similarity."""
    most = np.minimum(place[i], place[j]) + np.minimum(n[i] - place[i], n[j] - place[j])
    return (NUM * np.maximum(n[i], n[j]) <= DEN * np.minimum(n[i], n[j])) & ((NUM + DEN) * most >= NUM * (n[i] + n[j]))


def _pair_table(found: list[np.ndarray]) -> pa.Table:
    out = np.unique(np.concatenate([np.empty((0, 2), np.int64), *found]), axis=0)
    return pa.table({"a": pa.array(out[:, 0], pa.int64()), "b": pa.array(out[:, 1], pa.int64())})


def _by_width(odd: list[np.ndarray]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """By width: parities as rows, of texts of that width and, folded, of the next; and the row of each text."""
    width, out = np.array([len(x) for x in odd]), {}
    for w in np.unique(width).tolist():
        own, wider = np.flatnonzero(width == w), np.flatnonzero(width == 2 * w)
        place = np.full(len(odd), -1)
        place[own], place[wider] = np.arange(len(own)), len(own) + np.arange(len(wider))
        out[w] = np.stack([odd[i] for i in own] + [odd[i][:w] ^ odd[i][w:] for i in wider]), place
    return out


def _tried(t: pa.Table, skip=None) -> Iterator[tuple[int, np.ndarray]]:
    """(i, js): rows of ``t`` that make allowed pairs of different components that parities leave.

    Parts in which one set has an odd and the other an even number of members hold at least one
    member of one set only, and sets of this similarity have (n + n') / 9 such members at most.
    A row of ``t`` is a text with its members of this call; sets of allowed sizes differ in width by two at most.
    ``skip(i, js)``: which pairs need no trial.
    """
    comps, keys, sizes = (t.column(c).to_numpy() for c in ("comp", "key", "n"))
    sizes, odd = sizes.astype(np.int64), [np.frombuffer(x.as_py(), U) for x in t.column("odd")]
    tables, lists = _by_width(odd), t.column("members").combine_chunks()
    row = np.repeat(np.arange(len(t)), np.diff(lists.offsets.to_numpy()))
    h, place = (lists.flatten().field(c).to_numpy().astype(np.int64) for c in ("h", "place"))
    order = np.lexsort((keys[row], sizes[row], h))
    h, row, place = h[order], row[order], place[order]
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(h)) + 1, [len(h)]])
    for x, y in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
        r, at = row[x:y], place[x:y]
        comp, n = comps[r], sizes[r]
        ends = np.searchsorted(NUM * n, DEN * n, "right").tolist()
        for i in range(len(r) - 1):
            j = np.arange(i + 1, ends[i])
            j = j[(comp[j] != comp[i]) & _allowed(n, at, i, j)]
            if skip and len(j):
                j = j[~skip(r[i], r[j])]
            if len(j):
                table, of = tables[len(odd[r[i]])]
                apart = np.bitwise_count(table[of[r[j]]] ^ table[of[r[i]]]).sum(1, dtype=np.int64)
                j = j[(NUM + DEN) * apart <= (DEN - NUM) * (n[i] + n[j])]
                if len(j):
                    yield int(r[i]), r[j]


def _rest(t: pa.Table) -> pa.Table:
    """The pairs of ``_tried`` as rows, each once a call. Their number grows with the square of a group; ``_active`` is what the stage uses."""
    t = t.combine_chunks()
    keys = t.column("key").to_numpy()
    return _pair_table([np.stack([np.minimum(keys[i], keys[j]), np.maximum(keys[i], keys[j])], axis=1) for i, j in _tried(t)])


def _active(t: pa.Table) -> pa.Table:
    """(key, comp, root) of the texts that stand in a pair of ``_tried``; such pairs connect components of one root.

    A pair of texts that are named already, of components connected already, adds nothing.
    """
    t = t.combine_chunks()
    comps = t.column("comp").to_numpy()
    root, named = comps.copy(), np.zeros(len(t), bool)
    for i, j in _tried(t, lambda i, j: named[i] & named[j] & (root[j] == root[i])):
        named[i] = named[j] = True
        met = np.unique(np.append(root[j], root[i]))
        if len(met) > 1:
            root[np.isin(root, met)] = met[0]
    return pa.table({"key": t.column("key").filter(pa.array(named)), "comp": pa.array(comps[named], pa.int64()), "root": pa.array(root[named], pa.int64())})


def _linked(t: pa.Table) -> pa.Table:
    """(a, b): similar texts by whole sets, as many pairs as connect all that such pairs connect, per unit of ``t``.

    A unit is a group of texts (grp, left = right), or two blocks of one, whose texts meet across.
    """
    t = t.combine_chunks()
    of = np.stack([t.column(c).to_numpy() for c in ("grp", "left", "right")])
    block, keys, comps, lists = (*(t.column(c).to_numpy() for c in ("block", "key", "comp")), t.column("value").combine_chunks())
    cuts, flat = lists.offsets.to_numpy(), lists.values.to_numpy().view(U)
    size = np.diff(cuts).astype(np.int64)
    order = np.lexsort((keys, size, *of))
    starts = np.flatnonzero(np.append(True, (np.diff(of[:, order], axis=1) != 0).any(0))) if len(order) else []
    found = []
    for r in np.split(order, starts[1:]):
        label, n, within = comps[r].copy(), size[r], of[1, r[0]] == of[2, r[0]]
        sets = [flat[cuts[x] : cuts[x + 1]] for x in r]
        odd = [parities(s) for s in sets]
        tables, ends = _by_width(odd), np.searchsorted(NUM * n, DEN * n, "right").tolist()
        for i in range(len(r) - 1):
            j = np.arange(i + 1, ends[i])
            j = j[(label[j] != label[i]) & (within | (block[r[j]] != block[r[i]]))]
            if not len(j):
                continue
            table, at = tables[len(odd[i])]
            apart = np.bitwise_count(table[at[j]] ^ table[at[i]]).sum(1, dtype=np.int64)
            j = j[(NUM + DEN) * apart <= (DEN - NUM) * (n[i] + n[j])]
            if not len(j):
                continue
            members = np.concatenate([sets[x] for x in j])
            place = np.minimum(np.searchsorted(sets[i], members), n[i] - 1)
            both = np.add.reduceat(sets[i][place] == members, np.append(0, np.cumsum(n[j])[:-1]), dtype=np.int64)
            j = j[DEN * both >= NUM * (n[i] + n[j] - both)]
            if len(j):
                met, first = np.unique(label[j], return_index=True)
                k = keys[r[j[first]]]
                found.append(np.stack([np.minimum(keys[r[i]], k), np.maximum(keys[r[i]], k)], axis=1))
                label[np.isin(label, met)] = label[i]
    return _pair_table(found)


def _possible(batches) -> Iterator[pa.RecordBatch]:
    """The pairs (a, b, sizes, parities) whose parities allow the similarity."""
    for batch in batches:
        n, keep = batch.column(2).to_numpy() + batch.column(3).to_numpy().astype(np.int64), []
        for both, x, y in zip(n.tolist(), batch.column(4), batch.column(5)):
            x, y = sorted((np.frombuffer(v.as_py(), U) for v in (x, y)), key=len)
            y = np.bitwise_xor.reduce(y.reshape(-1, len(x)), axis=0)
            keep.append((NUM + DEN) * int(np.bitwise_count(x ^ y).sum()) <= (DEN - NUM) * both)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))


def _measured(texts: DataFrame, keys: DataFrame, measure, ddl: str, name: str) -> DataFrame:
    """``measure`` of the texts with these keys, a row per key; keys under ``MAX_KEYS`` go to the texts, more meet them in a shuffle."""
    keys = materialise(keys.distinct(), "keys")
    known = F.broadcast(keys) if keys.count() <= MAX_KEYS else keys
    return materialise(texts.join(known, "key", "left_semi").mapInArrow(measure, ddl).dropDuplicates(["key"]), name)


def _verify(near: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs of Jaccard >= 4/5, by whole sets, compared a pair at a time."""
    sets = _measured(texts, near.select(F.explode(F.array("a", "b")).alias("key")), _sets, "key long, value array<long>", "sets")
    full = near.join(sets.toDF("a", "x"), "a").join(sets.toDF("b", "y"), "b")
    both = F.size(F.array_intersect("x", "y"))
    return materialise(full.where(DEN * both >= NUM * (F.size("x") + F.size("y") - both)).select("a", "b"), "pairs_sets")


def similar_texts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(a, b): hashes (xxhash64) of texts with shingle sets of Jaccard >= 4/5; as many of such pairs as connect all that such pairs connect."""
    spark = docs.sparkSession
    texts = docs.where(F.col(text_col).isNotNull()).select(F.xxhash64(text_col).alias("key"), F.col(text_col).cast("binary").alias("text"))
    total, size = texts.agg(F.count(F.lit(1)), F.sum(F.length("text"))).first()
    share = int(min(1.0, SAMPLE / max(1, total)) * (1 << 30))
    sample = texts.where(F.pmod("key", F.lit(1 << 30)) < share).mapInArrow(_members, "h long")
    often = sample.groupBy("h").count().where("count > 1").toArrow()
    h, times = often.column("h").to_numpy().view(U), often.column("count").to_numpy()
    order = np.argsort(h)
    # the last entry is above every hash looked up in vain
    shared = spark.sparkContext.broadcast((np.append(h[order], U(2**64 - 1)), np.append(times[order], 0)))
    bits = max(4, ((size or 0) // BUCKET_TEXT).bit_length())
    placed = texts.mapInArrow(lambda it: _prefixes(it, shared, bits), "bucket int, h binary, key binary, n binary, place binary")
    rows = materialise(placed.groupBy("bucket").applyInArrow(_postings, "h long, key long, n long, place long, hub long"), "postings")
    sketches = _measured(texts, rows.select("key"), _sketches, "key long, n int, odd binary", "sketches")
    stars = rows.where("hub is not null").select(F.least("key", "hub").alias("a"), F.greatest("key", "hub").alias("b")).distinct()
    stars = stars.join(sketches.toDF("a", "m", "x"), "a").join(sketches.toDF("b", "n", "y"), "b").select("a", "b", "m", "n", "x", "y")
    links = _verify(materialise(stars.mapInArrow(_possible, "a long, b long"), "stars"), texts)
    comps = connected_components(links, "a", "b").toDF("key", "comp")
    rows = materialise(rows.join(comps, "key", "left").select("h", "key", "place", F.coalesce("comp", "key").alias("comp")), "joined")
    # a member whose texts are all in one component by now has no pair left to try
    several = rows.groupBy("h").agg(F.min("comp").alias("low"), F.max("comp").alias("high")).where("low < high").select("h")
    bucket = F.pmod(F.xxhash64("h"), F.lit(1 << bits)).alias("bucket")
    # a text's parities go to a bucket once, with all members the text has there
    held = rows.join(several, "h", "left_semi").groupBy("key", "comp", bucket).agg(F.collect_list(F.struct("h", "place")).alias("members"))
    rest = held.join(sketches, "key").groupBy("bucket").applyInArrow(_active, "key long, comp long, root long")
    return links.unionByName(_met(materialise(rest.distinct(), "candidates"), texts))


def _met(active: DataFrame, texts: DataFrame) -> DataFrame:
    """(a, b): links between the components of ``active`` (key, comp, root), by whole sets compared in the task."""
    groups = connected_components(active, "comp", "root").toDF("comp", "grp")
    sets = _measured(texts, active.select("key"), _sets, "key long, value array<long>", "sets")
    sets = materialise(sets.join(active.select("key", "comp").distinct().join(groups, "comp"), "key"), "grouped")
    blocks_of = materialise(sets.groupBy("grp").agg(F.ceil(F.sum(F.size("value")) / UNIT).alias("blocks"), F.sum(F.size("value")).alias("total"), F.count(F.lit(1)).alias("n")), "groups")
    members = blocks_of.agg(F.sum(F.col("total") * F.col("blocks"))).first()[0] or 0
    block, other = F.pmod(F.xxhash64("key"), F.col("blocks")), F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    dealt = join_hot(sets, blocks_of.select("grp", "blocks", "n"), ["grp"], "n").withColumn("block", block).withColumn("other", other)
    dealt = dealt.select("grp", F.least("block", "other").alias("left"), F.greatest("block", "other").alias("right"), "block", "key", "comp", "value")
    bucket = F.pmod(F.xxhash64("grp", "left", "right"), F.lit(max(16, members // UNIT))).alias("bucket")
    return materialise(dealt.select(bucket, "*").groupBy("bucket").applyInArrow(_linked, "a long, b long"), "pairs_met")


def _components(docs: DataFrame, id_col: str, text_col: str, threshold: int, similar: bool = False) -> DataFrame:
    """doc_id, check, fp, component_id of every row; ``similar`` links texts of like shingle sets too."""
    rows = materialise(fingerprints(docs, id_col, text_col), "fingerprints")
    fps = materialise(rows.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("n")), "fps")
    links = close_pairs(fps, threshold)
    if similar:
        named = rows.select("check", "fp").distinct()
        alike = similar_texts(docs, text_col).join(named.toDF("a", "src"), "a").join(named.toDF("b", "dst"), "b")
        links = links.unionByName(alike.select("src", "dst"))
    comps = connected_components(links)
    member = materialise(
        fps.join(comps, fps["fp"] == comps["node"], "left").select("fp", "first_id", "n", F.coalesce("component", "fp").alias("component")), "members"
    )
    least = materialise(member.groupBy("component").agg(F.min("first_id").alias("component_id"), F.count(F.lit(1)).alias("n_fps")), "least")
    named = materialise(join_hot(member, least, ["component"], "n_fps").select("fp", "n", "component_id"), "named")
    return join_hot(rows, named, ["fp"], "n").select("doc_id", "check", "fp", "component_id")


def simhash_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: int = THRESHOLD) -> DataFrame:
    """doc_id, fingerprint (hex), component_id (smallest doc_id reachable over links)."""
    rows = _components(docs, id_col, text_col, threshold)
    return rows.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose id is the smallest of its component, by fingerprints and by shingle sets.

    A row goes by its id and a hash of its text, so a row with a null or repeated id never takes
    another text with it. Of a component of only null ids all rows stay.
    """
    rows = _components(docs, "doc_id", "text", THRESHOLD, similar=True).where("not (doc_id <=> component_id)")
    dropped = rows.select(F.col("doc_id").alias("_id"), F.col("check").alias("_check")).distinct()
    same_text = F.xxhash64(docs["text"]) == dropped["_check"]
    return docs.join(dropped, docs["doc_id"].eqNullSafe(dropped["_id"]) & same_text, "left_anti")
