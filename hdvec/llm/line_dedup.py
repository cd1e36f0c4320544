"""Repeated line runs from a suffix array over line-ID sequences.

A document is the sequence of its non-blank lines (spaces, tabs and carriage returns at a
line's end aside). Its line IDs are classes of equal 128-bit line hashes.

Suffix array. Prefix doubling sorts all suffixes that start with a repeated line: in round
k the suffixes that agree in their first 2**k lines are told apart by the place of the
suffix that many lines on, and a distributed sort of the distinct pairs numbers the new
classes. A suffix keeps the numbers of all its rounds as one binary key, so sorting by key
is the suffix array. A suffix leaves the rounds when it is alone in its class or runs into
a line that occurs once or into the end; the longest repeat decides the number of rounds.

Longest common prefixes. Two neighbours whose keys agree in j numbers share 2**(j-1) lines;
what is left is looked up that many lines on, until nothing more agrees.

Intervals. For each suffix the deepest longest-common-prefix interval in which an earlier
suffix (by doc_id, line) stands gives the number of lines that repeat earlier text. The
suffix with the later place of the deepest neighbouring pair is settled by that pair and
leaves the array; the array is contracted so inside its sorted partitions, then between
them in a tree, where at most two chains as long as the longest run are left of each.
Runs of ``min_lines`` or more lines that repeat earlier ones are deleted.

Special inputs: null and empty texts have no lines and come back as they are; blank lines
take no part and stay; rows that repeat doc_id and text are one document; different texts
under one id are different documents, ordered by a hash; null ids take no part; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import join_hot, materialise

MIN_LINES = 2
WHITE = " \t\r"
FAN_IN = 16
PLACE = ["doc_id", "check", "pos"]
WIDTH = 8  # bytes of one number in a key
ROWS = 1 << 16  # suffixes of a sorted partition, which a Python task holds at once


def lines_of(docs: DataFrame) -> DataFrame:
    """(at, doc_id, check, pos, h1, h2): check is a hash of the text, pos counts non-blank lines from 0.

    ``at`` numbers the lines of a document one after another and leaves a number out behind it.
    """
    each = F.transform(F.split("text", "\n"), lambda x: F.rtrim(x, F.lit(WHITE)))
    full = F.concat(F.filter(each, lambda x: F.length(x) > 0), F.array(F.lit(None).cast("string")))
    rows = docs.where("doc_id is not null and text is not null").select("doc_id", F.xxhash64("text").alias("check"), F.posexplode(full).alias("pos", "t"))
    rows = rows.withColumn("at", F.monotonically_increasing_id()).where("t is not null")
    return rows.select("at", *PLACE, F.xxhash64("t").alias("h1"), F.xxhash64("t", F.lit(1)).alias("h2"))


def _number(rank: str, ends) -> F.Column:
    """Eight bytes that sort like ``rank``; the last bit says that the class ends here."""
    return F.unhex(F.lpad(F.hex(F.col(rank) * 2 + ends.cast("long")), 2 * WIDTH, "0"))


def _sorted(rows: DataFrame, n: int, *keys: str) -> DataFrame:
    """``n`` rows in global order, in partitions of about ROWS whatever their bytes: by bytes, well packed keys would make them large."""
    return rows.repartitionByRange(max(1, -(-n // ROWS)), *keys).sortWithinPartitions(*keys)


CLASSES = pa.schema([("at", pa.int64()), ("key", pa.binary()), ("ends", pa.bool_()), ("pid", pa.int64()), ("rank", pa.int64()), ("n", pa.int64()), ("lead", pa.bool_()), ("trail", pa.bool_()), ("edge", pa.binary())])
CLASSES_DDL = "at long, key binary, ends boolean, pid long, rank long, n long, lead boolean, trail boolean, edge binary"


def _classes(batches) -> Iterator[pa.RecordBatch]:
    """Numbers the classes of equal (old, ahead, stops) in one sorted partition; ``edge`` marks its first and last row."""
    pid, batches = TaskContext.get().partitionId(), [b for b in batches if b.num_rows]
    if not batches:
        return
    part = pa.Table.from_batches(batches).combine_chunks()
    old, ahead, stops = (part.column(c).combine_chunks() for c in ("old", "ahead", "stops"))
    first = np.ones(part.num_rows, bool)
    for column in (old, ahead, stops):
        changed = pc.not_equal(column[1:], column[:-1]).to_numpy(zero_copy_only=False)
        first[1:] = changed if column is old else first[1:] | changed
    start = np.flatnonzero(first)
    number = np.cumsum(first) - 1
    edge = [None] * part.num_rows
    for i in (0, -1):
        edge[i] = old[i].as_py().to_bytes(8, "big") + bytes([stops[i].as_py()]) + ahead[i].as_py()
    count = np.diff(np.append(start, len(first)))
    columns = [part.column("at"), part.column("key"), stops, np.full(len(first), pid), (pid << 33) + start[number], count[number], number == 0, number == number[-1], pa.array(edge, pa.binary())]
    yield from pa.Table.from_arrays([pa.chunked_array([c]) if not isinstance(c, pa.ChunkedArray) else c for c in (x if isinstance(x, (pa.Array, pa.ChunkedArray)) else pa.array(x) for x in columns)], schema=CLASSES).to_batches(max_chunksize=1 << 16)


def tell_apart(pairs: DataFrame, n: int) -> DataFrame:
    """(at, key, ends, rank, n): ``n`` rows of (at, key, old, ahead, stops) by one distributed sort, their class's number behind the key.

    A class that runs over several sorted partitions is put together from one row of each.
    """
    told = materialise(_sorted(pairs, n, "old", "ahead", "stops", "at").mapInArrow(_classes, CLASSES_DDL), "classes")
    edges, open_, fixed = told.where("edge is not null").select("pid", "lead", "trail", "rank", "n", "edge").collect(), None, {}
    for r in sorted(edges, key=lambda r: (r.pid, not r.lead, r.trail)):
        if open_ and open_["edge"] == r.edge:
            if (r.pid, r.lead) not in fixed:
                open_["n"] += r.n
        else:
            open_ = {"edge": r.edge, "rank": r.rank, "n": r.n}
        fixed[r.pid, r.lead] = open_
    rows = [(pid, lead, c["rank"], c["n"]) for (pid, lead), c in fixed.items()]
    fix = F.broadcast(told.sparkSession.createDataFrame(rows, "pid long, lead boolean, rank1 long, n1 long"))
    edge = (F.col("told.pid") == F.col("fix.pid")) & (F.col("told.lead") == F.col("fix.lead")) & (F.col("told.lead") | F.col("told.trail"))
    both = told.drop("edge").alias("told").join(fix.alias("fix"), edge, "left")
    rows = both.select("at", "key", "ends", F.coalesce("rank1", "rank").alias("rank"), F.coalesce("n1", "n").alias("n"))
    return rows.withColumn("key", F.concat("key", _number("rank", F.col("ends"))))


def suffix_keys(lines: DataFrame) -> tuple[DataFrame, DataFrame]:
    """((at, key) of every suffix whose first line repeats, (at, doc_id, check, pos) of the same); key order is suffix order.

    Suffixes with equal keys agree up to a line that occurs once or the end; any order of them will do.
    """
    repeated = lines.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    ranked = materialise(repeated.orderBy("h1", "h2").withColumn("rank", F.monotonically_increasing_id()), "ranks")
    first = materialise(join_hot(lines, ranked, ["h1", "h2"], "n").groupBy(*PLACE).agg(F.min("at").alias("at"), F.max("rank").alias("rank")), "suffixes")
    rows = first.select("at", _number("rank", F.lit(False)).alias("key"), F.lit(False).alias("ends"), "rank", F.lit(2).alias("n"))
    finished, depth, settled = [], 1, (F.col("n") == 1) | F.col("ends")
    while True:
        open_, everything = rows.where(~settled), rows.select("at", "key", "ends")
        for part in finished:
            everything = everything.unionByName(part)
        n = open_.count()
        if not n:
            return everything.select("at", "key"), first.select("at", *PLACE)
        finished.append(rows.where(settled).select("at", "key", "ends"))
        ahead = everything.select((F.col("at") - depth).alias("at"), F.col("key").alias("ahead"), F.col("ends").alias("stops"))
        pairs = open_.select("at", "key", F.col("rank").alias("old")).hint("merge").join(ahead, "at", "left")
        rows = tell_apart(pairs.withColumns({"ahead": F.coalesce("ahead", F.lit(b"")), "stops": F.coalesce("stops", F.lit(True))}), n)
        depth *= 2


def shared_lines(a: bytes | None, b: bytes | None) -> int:
    """Lines that two suffixes share by their keys: a power of two, the rest is less than that again."""
    if not a or not b:
        return 0
    j = 0
    while j < len(a) and a[j : j + WIDTH] == b[j : j + WIDTH] and not a[j + WIDTH - 1] & 1:
        j += WIDTH
    return 1 << (j // WIDTH - 1) if j else 0


NEIGHBOURS = pa.schema([(c, pa.int64()) for c in ("pid", "idx", "at", "at0", "n", "step")])
NEIGHBOURS_DDL = ", ".join(f"{c} long" for c in NEIGHBOURS.names)


def _neighbours(part: pa.Table, ends: dict) -> pa.Table:
    """Each suffix of a sorted partition beside the one before; n lines known to be shared."""
    part = part.sort_by("idx")
    before, rows = ends.get(part.column("pid")[0].as_py()), []
    for pid, idx, at, key in zip(*(part.column(c).to_pylist() for c in ("pid", "idx", "at", "key"))):
        n = shared_lines(before[1], key) if before else 0
        rows.append((pid, idx, at, before[0] if before else None, n, n))
        before = (at, key)
    return pa.Table.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], schema=NEIGHBOURS)


def _deeper(batches) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        step = [shared_lines(a, b) for a, b in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist())]
        n = [x + y for x, y in zip(batch.column("n").to_pylist(), step)]
        yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in NEIGHBOURS.names[:-2]), pa.array(n, pa.int64()), pa.array(step, pa.int64())], schema=NEIGHBOURS)


def common_prefixes(keys: DataFrame, min_lines: int) -> DataFrame:
    """(pid, idx, at, lcp): the suffix array in sorted partitions, with the lines each suffix shares with the one before."""
    placed = _sorted(keys, keys.count(), "key", "at").select("at", "key", F.spark_partition_id().cast("long").alias("pid"), F.monotonically_increasing_id().alias("idx"))
    array = materialise(placed, "array")
    keys = array.select("at", "key")
    lasts = sorted(array.groupBy("pid").agg(F.max_by(F.struct("at", "key"), "idx").alias("s")).collect())  # one row per partition
    ends = {b[0]: (a[1][0], bytes(a[1][1])) for a, b in zip(lasts, lasts[1:])}
    shared = keys.sparkSession.sparkContext.broadcast(ends)
    open_ = materialise(array.groupBy("pid").applyInArrow(lambda t: _neighbours(t, shared.value), NEIGHBOURS_DDL), "neighbours")
    # known depth n, last step s: at most s - 1 lines more
    more, done = (F.col("step") > 1) & (F.col("n") + F.col("step") > min_lines), []
    while True:
        done.append(open_.where(~more))
        rest = open_.where(more)
        if rest.isEmpty():
            break
        here = rest.withColumns({"to": F.col("at") + F.col("n"), "to0": F.col("at0") + F.col("n")})
        both = here.hint("merge").join(keys.toDF("to", "a"), "to", "left").hint("merge").join(keys.toDF("to0", "b"), "to0", "left")
        open_ = materialise(both.select(*NEIGHBOURS.names, "a", "b").mapInArrow(_deeper, NEIGHBOURS_DDL), "neighbours")
    out = done[0]
    for part in done[1:]:
        out = out.unionByName(part)
    return out.select("pid", "idx", "at", F.col("n").alias("lcp"))


def contract(places: list, lcp: list[int], min_lines: int, last: bool) -> tuple[list[int | None], list[int], int | None]:
    """(per suffix the lines it repeats of earlier ones, None if its deepest neighbour lies outside; lcp left; lcp of the tail).

    ``lcp[i]`` is what i shares with the one before. ``last``: nothing follows.
    """
    n, unknown = len(places), 1 << 62
    lcp = [*lcp, 0 if last else unknown]
    left, right, found = list(range(-1, n - 1)), list(range(1, n + 1)), [None] * n
    todo = list(range(n - 1, -1, -1))
    while todo:
        i = todo.pop()
        if found[i] is not None:
            continue
        before, after = left[i], right[i]
        a, b = lcp[i], lcp[after]
        if max(a, b) < min_lines:
            found[i] = 0
        elif a >= b and before >= 0 and places[before] < places[i]:
            found[i] = a
        elif b >= a and after < n and places[after] < places[i]:
            found[i] = b
        else:
            continue
        lcp[after] = min(a, b)
        if after < n:
            left[after] = before
            todo.append(after)
        if before >= 0:
            right[before] = after
            todo.append(before)
    return found, lcp, None if lcp[n] == unknown else lcp[n]


INTERVALS = pa.schema([(c, pa.int64()) for c in ("pid", "idx", "doc_id", "check", "pos", "lcp", "n_lines")])
INTERVALS_DDL = ", ".join(f"{c} long" for c in INTERVALS.names)


def _intervals(part: pa.Table, min_lines: int, last: bool) -> pa.Table:
    """Settled suffixes with their n_lines; what is left has none, and a row without doc_id holds the lcp of a tail."""
    part = part.sort_by("idx")
    rows, floor = [], None
    for pid, idx, doc, check, pos, lcp in zip(*(part.column(c).to_pylist() for c in INTERVALS.names[:-1])):
        lcp = lcp if floor is None else min(lcp, floor)
        floor = lcp if doc is None else None
        if doc is not None:
            rows.append((pid, idx, doc, check, pos, lcp))
    found, lcp, tail = contract([r[2:5] for r in rows], [r[5] for r in rows], min_lines, last)
    if floor is not None and not last:
        tail = floor if tail is None else min(tail, floor)
    out = [(*r[:5], x, n) for r, x, n in zip(rows, lcp, found) if n is None or n >= min_lines]
    if tail is not None and not last:
        end = part.slice(part.num_rows - 1)
        out.append((end.column("pid")[0].as_py(), end.column("idx")[0].as_py(), None, None, None, tail, None))
    return pa.Table.from_arrays([pa.array(c, pa.int64()) for c in (zip(*out) if out else [()] * 7)], schema=INTERVALS)


def _settle(min_lines: int, last: bool):
    return lambda part: _intervals(part, min_lines, last)


def repeats(array: DataFrame, places: DataFrame, min_lines: int) -> DataFrame:
    """(doc_id, check, pos, n_lines): suffixes whose first n_lines (at least ``min_lines``) stand earlier, at their longest."""
    top = array.agg(F.max("pid")).first()[0]
    if top is None:
        return places.select(*PLACE, F.lit(0).cast("long").alias("n_lines"))
    array = array.join(places, "at").select("pid", "idx", *PLACE, "lcp")
    size, out = 1, None
    while True:
        last = size > top
        step = materialise(array.groupBy(F.expr(f"pid div {size}")).applyInArrow(_settle(min_lines, last), INTERVALS_DDL), "intervals")
        settled = step.where("n_lines is not null").select(*PLACE, "n_lines")
        out = settled if out is None else out.unionByName(settled)
        if last:
            return out
        array, size = step.where("n_lines is null").drop("n_lines"), size * FAN_IN


RUN = pa.list_(pa.struct([("first_line", pa.int32()), ("n_lines", pa.int32())]))
DDL = "doc_id long, n_lines long, n_deleted long, runs array<struct<first_line:int,n_lines:int>>, repeats array<struct<first_line:int,n_lines:int>>, kept string"
RESULT = pa.schema([("doc_id", pa.int64()), ("n_lines", pa.int64()), ("n_deleted", pa.int64()), ("runs", RUN), ("repeats", RUN), ("kept", pa.string())])


def _delete(batches) -> Iterator[pa.RecordBatch]:
    for batch in (b.slice(lo, 1024) for b in batches for lo in range(0, b.num_rows, 1024)):
        rows = []
        for key, text, found in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2)):
            text = text.as_py()
            lines = text.split("\n") if text else []
            found = sorted((f["pos"], f["n_lines"]) for f in found.as_py() or [])
            full = [i for i, x in enumerate(lines) if x.rstrip(WHITE)] if found else []
            out, longest, end = set(), [], 0
            for pos, n in found:
                if pos + n > end:  # else the tail of a run that started earlier
                    longest.append({"first_line": full[pos], "n_lines": n})
                    out.update(full[max(pos, end) : pos + n])
                    end = pos + n
            runs = [list(g) for _, g in groupby(enumerate(sorted(out)), lambda x: x[1] - x[0])]
            kept = "\n".join(x for i, x in enumerate(lines) if i not in out) if out else text
            rows.append((key, len(lines), len(out), [{"first_line": r[0][1], "n_lines": len(r)} for r in runs], longest, kept))
        yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows) if rows else [()] * 6, RESULT.types)], schema=RESULT)


def line_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_lines: int = MIN_LINES) -> DataFrame:
    """doc_id, n_lines, n_deleted, runs (first line and number of lines of each deleted stretch), repeats, kept (the text left).

    ``repeats``: the maximal runs of non-blank lines that stand earlier; they may overlap.
    """
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    keys, places = suffix_keys(materialise(lines_of(docs), "lines"))
    found = repeats(common_prefixes(keys, min_lines), places, min_lines)
    gone = found.groupBy("doc_id", "check").agg(F.collect_list(F.struct("pos", "n_lines")).alias("found"))
    return docs.withColumn("check", F.xxhash64("text")).join(gone.hint("merge"), ["doc_id", "check"], "left").select("doc_id", "text", "found").mapInArrow(_delete, DDL)
