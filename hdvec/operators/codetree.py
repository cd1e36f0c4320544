"""Spanning-tree index over codes: shared distance arithmetic, subtree pruning, distribution.

Distinct codes are dealt to cells of bounded size, near codes to one cell; each cell's minimum
spanning forest is laid out in preorder, so a subtree is a slice. A node's radius is its largest
distance to a descendant's reconstruction (plus, for exact answers, that descendant's
quantisation error). Searching goes level by level: a child's distance is its parent's with the
entries of the differing parts exchanged, and a subtree whose lower bound cannot beat the
threshold is left.

A cell is one row of packed arrays, so a search over few queries is one pass over those rows
without an exchange of nodes. Where only answers count (``knn``, ``within``), many queries are routed
by the cells' centres and meet the cells in an equi-join on the cell. The filter tree (what stands above the boundary nodes) goes to
every machine, and only subtrees that may hold an answer are read.

Special inputs: null vectors must be removed before (``ingest_vectors``); equal distances are
ordered by obj_id; repeated rows are members like others; an empty table gives an index without
cells and no answers; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain, islice

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hdvec.operators import pq
from hdvec.operators.search import EXACT_ROWS, QUERY_BLOCK_BYTES, matrix, query_blocks, rank_top
from hdvec.plans.scratch import materialise, scratch_path

MAX_CELL, SAMPLE = 20_000, 20_000
MAX_SHARED = 256 << 20  # bytes of cell centres, filter tree or id filter that go to every task
EPS = 1e-6
SMALL, TILE = 32_768, 1 << 20  # codes of a cell that many queries traverse at once; entries of such a step
QUERY_ROWS = 16_384  # of many queries, those that meet a cell in a task
CELL_ROWS, SEEDS = 40_000, 4096  # raw vectors that meet a cell in a task; raw vectors that bound the k-th distance beforehand
WHOLE, FILTER = -2, -1
ROWS = "cell int, sub int, machine int, n int, codes binary, pre array<int>, last array<int>, parent array<int>, depth array<int>, w array<int>, radius array<double>, reach array<double>, err array<double>, counts array<int>, members array<long>, subtree array<int>, heads array<int>, ups array<int>, centre array<double>, far double, far_reach double"
NODES = "cell int, pre int, last int, parent int, depth int, w int, code array<int>, radius double, reach double, err double, members array<long>, subtree int"
FOUND = "query_id long, obj_id long, dist double, lookups long, visited long, pruned long, cell int"
FOUND_SCHEMA = pa.schema([("query_id", pa.int64()), ("obj_id", pa.int64()), ("dist", pa.float64()), ("lookups", pa.int64()), ("visited", pa.int64()), ("pruned", pa.int64()), ("cell", pa.int32())])


def layout(codes: np.ndarray, err: np.ndarray, book: np.ndarray, method: str, max_diff: int, max_subtree: int) -> dict[str, np.ndarray]:
    """Preorder arrays of one cell's forest; ``order`` maps places to input rows."""
    n, parts = codes.shape
    nearby: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    for a, b, w in pq.tree_edges(codes, method, max_diff):
        nearby[a].append((b, w))
        nearby[b].append((a, w))
    vec = book[np.arange(parts), codes].reshape(n, -1)
    group, seen = [], np.zeros(n, bool)
    for s in range(n):
        if not seen[s]:
            comp, stack = [], [s]
            seen[s] = True
            while stack:
                i = stack.pop()
                comp.append(i)
                for j, _ in nearby[i]:
                    if not seen[j]:
                        seen[j] = True
                        stack.append(j)
            comp = np.array(sorted(comp))
            group.append(int(comp[((vec[comp] - vec[comp].mean(0)) ** 2).sum(1).argmin()]))
    order, parent, depth, weight = [], [], [], []
    placed = np.full(n, -1)
    for r in group:
        stack = [(r, -1, 0, parts)]
        while stack:
            i, p, d, w = stack.pop()
            placed[i] = len(order)
            order.append(i)
            parent.append(p)
            depth.append(d)
            weight.append(w)
            stack += [(j, placed[i], d + 1, e) for j, e in sorted(nearby[i], reverse=True) if placed[j] < 0]
    order, parent, depth = np.array(order), np.array(parent), np.array(depth)
    last = np.arange(n)
    for i in range(n - 1, -1, -1):
        if parent[i] >= 0:
            last[parent[i]] = max(last[parent[i]], last[i])
    v, e = vec[order], err[order]
    radius, reach = np.zeros(n), np.zeros(n)
    for i in range(n):
        d = np.sqrt(((v[i : last[i] + 1] - v[i]) ** 2).sum(1))
        radius[i], reach[i] = d.max(), (d + e[i : last[i] + 1]).max()
    subtree = np.full(n, -1)
    i, head = 0, -1
    while i < n:  # the highest nodes whose subtrees fit are boundary nodes; what stands above is the filter tree
        end = last[i] + 1
        if end - i > max_subtree:
            i, head = i + 1, -1
            continue
        if head < 0 or parent[i] != parent[head] or end - head > max_subtree:
            head = i  # small subtrees side by side under one parent travel together
        subtree[i:end] = head
        i = end
    return {"order": order, "parent": parent, "depth": depth, "w": np.array(weight), "last": last, "radius": radius, "reach": reach, "subtree": subtree}


@dataclass
class CodeTree:
    """The stored rows of all cells (whole, filter tree, subtrees) and the codebook."""

    spark: SparkSession
    path: str
    book: np.ndarray
    parts: int

    def rows(self, kind: str) -> DataFrame:
        """``whole``: a row per cell; ``filter``: its filter tree; ``subtree``: its subtrees, a folder per machine."""
        test = {"whole": f"machine = {WHOLE}", "filter": f"machine = {FILTER}", "subtree": "machine >= 0"}[kind]
        return self.spark.read.schema(ROWS).parquet(self.path).where(test)

    @property
    def cells(self) -> int:
        return self.rows("whole").count()

    def nodes(self) -> DataFrame:
        """One row per code."""
        parts, wide = self.parts, code_type(self.book)

        def open_(batches):
            for batch in batches:
                for r in batch.to_pylist():
                    ends = np.cumsum(r["counts"]).tolist()
                    code = np.frombuffer(r["codes"], wide).reshape(-1, parts).astype(int).tolist()
                    members = [r["members"][e - c : e] for e, c in zip(ends, r["counts"])]
                    yield pa.RecordBatch.from_pydict({"cell": pa.array([r["cell"]] * r["n"], pa.int32()), **{c: pa.array(r[c], pa.int32()) for c in ("pre", "last", "parent", "depth", "w")}, "code": pa.array(code, pa.list_(pa.int32())), **{c: pa.array(r[c], pa.float64()) for c in ("radius", "reach", "err")}, "members": pa.array(members, pa.list_(pa.int64())), "subtree": pa.array(r["subtree"], pa.int32())})

        return self.rows("whole").mapInArrow(open_, NODES)


def code_type(book: np.ndarray):
    """One byte a part for up to 256 centroids."""
    return np.uint8 if book.shape[1] <= 256 else np.uint16


def _deal(grouped: DataFrame, book: np.ndarray, cells: int) -> DataFrame:
    """Near codes to one cell: the nearest of centres fitted on a bounded sample of reconstructions."""
    chosen = np.array([r[0] for r in grouped.orderBy(F.xxhash64("code"), "code").limit(SAMPLE).select("code").collect()])
    m = np.arange(len(book))
    centres = pq.lloyd(book[m, chosen].reshape(len(chosen), -1), min(cells, len(chosen)), 10, 7)
    shared = grouped.sparkSession.sparkContext.broadcast((book, centres))

    def place(batches):
        book, c = shared.value
        for batch in batches:
            codes = matrix(batch.column("code")).astype(np.int64)
            x = book[m, codes].reshape(len(codes), -1) if len(codes) else np.empty((0, c.shape[1]))
            near = ((c * c).sum(1) - 2 * x @ c.T).argmin(1) if len(x) else np.empty(0, int)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(near, pa.int32())], [*batch.schema.names, "cell"])

    return grouped.mapInArrow(place, "code array<int>, members array<long>, n long, err double, cell int")


def _bounded(dealt: DataFrame, max_cell: int) -> DataFrame:
    """Cells of more than ``max_cell`` codes are dealt on by a hash of the code."""
    big = dealt.groupBy("cell").count().where(F.col("count") > max_cell).collect()  # at most codes / max_cell rows
    if not big:
        return dealt
    top = dealt.agg(F.max("cell")).first()[0] + 1
    ways = F.create_map(*[F.lit(x) for r in big for x in (r[0], -(-r[1] * 5 // (4 * max_cell)))])
    salt = F.coalesce(F.pmod(F.xxhash64("code"), ways[F.col("cell")]), F.lit(0))
    return dealt.withColumn("cell", (F.col("cell") + salt * top).cast("int"))


def _row(cell: int, sub: int, t: dict, codes: np.ndarray, err: np.ndarray, members: list, at: np.ndarray, vec: np.ndarray, wide) -> dict:
    heads = []
    if sub == FILTER:
        heads = [(int(h), int(t["parent"][h])) for h in np.unique(t["subtree"][t["subtree"] >= 0])]
    centre = vec[at].mean(0) if len(at) else np.zeros(vec.shape[1])
    d = np.sqrt(((vec[at] - centre) ** 2).sum(1))
    return {
        "cell": cell, "sub": sub, "machine": min(sub, 0), "n": len(at), "codes": codes[at].astype(wide).tobytes(), "pre": at, **{c: t[c][at] for c in ("last", "parent", "depth", "w", "radius", "reach", "subtree")},
        "err": err[at], "counts": np.array([len(members[i]) for i in at], np.int32), "members": np.concatenate([members[i] for i in at]) if len(at) else np.empty(0, np.int64),
        "heads": [h for h, _ in heads], "ups": [u for _, u in heads], "centre": centre, "far": float(d.max(initial=0)), "far_reach": float((d + err[at]).max(initial=0)),
    }


def build(base: DataFrame, book: np.ndarray, cells: int = 1, method: str = "buckets", max_diff: int | None = None, max_subtree: int = 64, path: str | None = None, machines: int = 8, max_cell: int = MAX_CELL) -> CodeTree:
    """Encode, group, deal near codes to cells, and lay out each cell's forest in one task.

    A ``cell`` column in ``base`` (say the leaf of a hierarchy) is taken as it is; otherwise the
    number of cells is raised until none is expected to hold over ``max_cell`` codes. Subtrees
    are spread evenly by size over ``machines`` folders.
    """
    spark, parts = base.sparkSession, len(book)
    max_diff = -(-parts // 2) - 1 if max_diff is None else max_diff
    coded, given = pq.encode(base, book), "cell" in base.columns
    if given:
        coded = coded.join(base.select("obj_id", F.col("cell").cast("int").alias("cell")), "obj_id")
    keys = ["cell", "code"] if given else ["code"]
    grouped = coded.groupBy(*keys).agg(F.sort_array(F.collect_list("obj_id")).alias("members"), F.count(F.lit(1)).alias("n"), F.max("err").alias("err"))
    grouped = materialise(grouped, "codes")
    if not given:
        cells = max(cells, -(-grouped.count() * 5 // (4 * max_cell)))
        grouped = grouped.withColumn("cell", F.lit(0)) if cells == 1 else materialise(_deal(grouped, book, cells), "dealt")
    dealt = _bounded(grouped, max_cell)
    shared, wide = spark.sparkContext.broadcast(book), code_type(book)

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.assign(key=pdf["code"].map(tuple)).sort_values("key").reset_index(drop=True)
        t = layout(np.stack(pdf["code"]).astype(np.int64), pdf["err"].to_numpy(), shared.value, method, max_diff, max_subtree)
        pdf = pdf.loc[t["order"]]
        codes, err, members = np.stack(pdf["code"]).astype(np.int64), pdf["err"].to_numpy(), [np.asarray(m, np.int64) for m in pdf["members"]]
        vec = shared.value[np.arange(parts), codes].reshape(len(codes), -1)
        subs = [WHOLE, FILTER, *np.unique(t["subtree"][t["subtree"] >= 0]).tolist()]
        at = lambda sub: np.arange(len(codes)) if sub == WHOLE else np.flatnonzero(t["subtree"] == sub)
        return pd.DataFrame([_row(int(pdf["cell"].iloc[0]), sub, t, codes, err, members, at(sub), vec, wide) for sub in subs])

    path = path or scratch_path(spark, "codetree")
    laid = materialise(dealt.groupBy("cell").applyInPandas(one, ROWS), "laid")
    order = laid.where("sub >= 0").select("cell", "sub", "n").orderBy(F.desc("n"), "cell", "sub")
    spread = order.select("cell", "sub", F.pmod(F.monotonically_increasing_id(), F.lit(machines)).cast("int").alias("at"))
    placed = laid.join(spread, ["cell", "sub"], "left").withColumn("machine", F.coalesce("at", "machine")).drop("at")
    placed.repartition("machine", "cell").sortWithinPartitions("machine", "cell", "sub").write.mode("overwrite").partitionBy("machine").parquet(path)
    return CodeTree(spark, path, book, parts)


class Slice:
    """Numpy form of one stored row: nodes in preorder, traversed by level. ``allowed``: sorted ids that count."""

    def __init__(self, row: dict, parts: int, wide, allowed: np.ndarray | None = None):
        self.code = np.frombuffer(row["codes"], wide).reshape(-1, parts).astype(np.int64)
        self.cell, n = row["cell"], len(self.code)
        self.pre, up, self.radius, self.reach, self.err, depth, self.count = (np.asarray(row[c]) for c in ("pre", "parent", "radius", "reach", "err", "depth", "counts"))
        place = np.minimum(np.searchsorted(self.pre, up), n - 1) if n else up
        self.parent = np.where((up >= 0) & (self.pre[place] == up), place, -1) if n else up
        self.size = np.asarray(row["last"]) - self.pre
        ids, cuts = np.asarray(row["members"], np.int64), np.concatenate([[0], np.cumsum(self.count)]).astype(int)
        if allowed is not None:
            keep = np.isin(ids, allowed)
            self.count = np.add.reduceat(np.append(keep, False), cuts[:-1]).astype(int) if n else self.count
            ids, cuts = ids[keep], np.concatenate([[0], np.cumsum(self.count)]).astype(int)
        self.ids, self.cuts, self.filtered = ids, cuts, allowed is not None
        self.levels = [np.flatnonzero(depth == d) for d in np.unique(depth)]
        self.top = np.arange(n)
        self.hold = self.count.astype(np.int64).copy()  # members of the subtree
        for i in range(n):
            if self.parent[i] >= 0:
                self.top[i] = self.top[self.parent[i]]
        for i in range(n - 1, -1, -1):
            if self.parent[i] >= 0:
                self.hold[self.parent[i]] += self.hold[i]
        self.roots = np.flatnonzero(self.parent < 0)
        self.below = self.hold[self.roots]

    def scan(self, table: np.ndarray, k: int | None, threshold: float | None, prune: bool, share: bool, exact: bool, bound: float = np.inf, order: str = "near"):
        """(visited nodes, their distances, bound, lookups, pruned nodes). ``bound`` seeds the k-th best.

        For the k nearest and ``order`` near, the subtrees of the nearest roots that hold k objects go
        first, which tightens the bound before the others are descended; ``level`` takes all at once.
        """
        n, parts = self.code.shape
        total, alive, m = np.zeros(n, np.int64), np.zeros(n, bool), np.arange(parts)
        total[self.roots] = pq.adc(table, self.code[self.roots])
        lookups, seen, upper, weight = len(self.roots) * parts, [], np.empty(0), np.empty(0, int)
        spread = self.reach if exact else self.radius
        first = np.ones(n, bool)
        if k and prune and order == "near":
            near = np.argsort(total[self.roots], kind="stable")
            near = self.roots[near[: int(np.searchsorted(np.cumsum(self.below[near]), k)) + 1]]
            first = np.isin(self.top, near)
        for turn in (first, ~first) if not first.all() else (first,):
            for level in self.levels:
                level = level[turn[level]]
                up = self.parent[level]
                go = (up < 0) | alive[np.maximum(up, 0)]
                if self.filtered:
                    go &= self.hold[level] > 0
                level, up = level[go], up[go]
                if not len(level):
                    continue
                child = up >= 0
                part, above = level[child], up[child]
                diff = self.code[part] != self.code[above]
                w = diff.sum(1)
                full = (2 * w >= parts) | (not share)
                change = np.where(diff, table[m, self.code[part]] - table[m, self.code[above]], 0).sum(1)
                total[part] = np.where(full, pq.adc(table, self.code[part]), total[above] + change)
                lookups += int(full.sum()) * parts + int(2 * w[~full].sum())
                d = pq.to_distance(total[level])
                seen.append(level)
                if k:
                    upper, weight = np.concatenate([upper, d + self.err[level] if exact else d]), np.concatenate([weight, self.count[level]])
                    best = np.argsort(upper, kind="stable")
                    at = int(np.searchsorted(np.cumsum(weight[best]), k))
                    upper, weight = upper[best][: at + 1], weight[best][: at + 1]
                    if at < len(upper):
                        bound = min(bound, upper[at])
                alive[level] = (d - spread[level] <= (bound if k else threshold) + EPS) if prune else True
        nodes = np.concatenate(seen) if seen else np.empty(0, int)
        pruned = int(self.size[nodes[~alive[nodes]]].sum())
        return nodes, pq.to_distance(total[nodes]), bound, lookups, pruned

    def scan_many(self, tables: np.ndarray, k: int | None, bound: np.ndarray, prune: bool) -> np.ndarray:
        """[queries, nodes]: which nodes an exact search must verify. ``bound`` per query: the threshold, or what the k-th best cannot exceed."""
        n, m = len(self.code), np.arange(self.code.shape[1])
        tables, total = np.ascontiguousarray(tables.transpose(1, 2, 0)), np.zeros((n, len(tables)), np.int64)  # a node's queries side by side
        alive, seen, upper = np.zeros(total.shape, bool), np.zeros(total.shape, bool), np.full((len(bound), n), np.inf) if k and n >= k else None
        met, told = 0, 0
        for level in self.levels:
            up = self.parent[level]
            child = up >= 0
            part, above, top = level[child], up[child], level[~child]
            for j in m:
                total[top] += tables[j, self.code[top, j]]
            total[part] = total[above]
            for j in m:
                differ = self.code[part, j] != self.code[above, j]
                a, b = part[differ], above[differ]
                total[a] += tables[j, self.code[a, j]] - tables[j, self.code[b, j]]
            go = alive[up] | ~child[:, None]
            d = pq.to_distance(total[level])
            seen[level] = go
            met += len(level)
            if upper is not None:  # a node holds one object at least
                upper[:, level] = np.where(go, d + self.err[level][:, None], np.inf).T
            if upper is not None and met >= 2 * told:  # the bound may stay looser for some levels
                told = met
                bound = np.minimum(bound, np.partition(upper, k - 1, axis=1)[:, k - 1])
            alive[level] = go & ((d - self.reach[level][:, None] <= bound + EPS) | (not prune))
        return (seen & (pq.to_distance(total) - self.err[:, None] <= bound + EPS)).T

    def answer(self, found, k: int | None, threshold: float | None, exact: bool) -> tuple[np.ndarray, np.ndarray, list[int]]:
        """(obj ids, distances, [lookups, visited, pruned]) of what a scan found."""
        nodes, d, bound, lookups, pruned = found
        slack = self.err[nodes] if exact else 0.0
        keep = (d - slack <= bound + EPS) if k else (d - slack < threshold + (EPS if exact else 0))
        picked, dist = nodes[keep], d[keep]
        obj = np.concatenate([self.ids[self.cuts[i] : self.cuts[i + 1]] for i in picked]) if len(picked) else np.empty(0, np.int64)
        dist = np.repeat(dist, self.count[picked])
        if k and not exact:
            order = np.lexsort((obj, dist))[:k]
            obj, dist = obj[order], dist[order]
        return obj, dist, [lookups, len(nodes), pruned]


def _found(qid: int, obj: np.ndarray, dist: np.ndarray, tally: list[int], cell: int) -> pa.RecordBatch:
    """The counters stand in the first row; obj_id -1 holds counters only."""
    if not len(obj):
        obj, dist = np.array([-1]), np.array([np.nan])
    sums = np.zeros((3, len(obj)), np.int64)
    sums[:, 0] = tally
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(obj), qid)), pa.array(obj), pa.array(dist), *map(pa.array, sums), pa.array(np.full(len(obj), cell, np.int32))], schema=FOUND_SCHEMA)


HOW = ("k", "threshold", "prune", "share", "exact")


def _search_slice(s: Slice, qid: int, vec: np.ndarray, book: np.ndarray, how: dict, bound: float = np.inf) -> pa.RecordBatch:
    found = s.scan(pq.lookup_table(vec, book), bound=bound, **how)
    return _found(qid, *s.answer(found, how["k"], how["threshold"], how["exact"]), s.cell)


def few(queries: DataFrame, limit: int = QUERY_BLOCK_BYTES) -> tuple[np.ndarray, np.ndarray] | None:
    """(ids, vectors) of a query table under ``limit`` bytes, else None."""
    n, width = queries.agg(F.count(F.lit(1)), F.max(F.size("vec"))).first()
    if n * (width or 0) * 8 > limit:
        return None
    rows = queries.select("query_id", "vec").collect()
    return np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], np.float64).reshape(len(rows), width or 0)


def scan(tree: CodeTree, queries: DataFrame, k: int | None = None, threshold: float | None = None, prune: bool = True, share: bool = True, exact: bool = False, scheme: str = "scatter", allowed: DataFrame | None = None, max_shared: int = MAX_SHARED, query_bytes: int = QUERY_BLOCK_BYTES, order: str = "near") -> DataFrame:
    """Candidates with counters: query_id, obj_id (-1: only counters), dist, lookups, visited, pruned, cell.

    ``scatter`` searches every cell (those whose ball lies beyond a range threshold are passed
    over) for every query; a query table of over ``query_bytes`` meets them block by block. ``filter_tree`` runs the queries over the filter tree, which every machine holds while
    it is under ``max_shared`` bytes (else scatter is used, with the same answers), and then only
    over subtrees that may still hold an answer, with the bound found so far. ``allowed`` (obj_id)
    filters inside the traversal: other members do not count, subtrees without one are left.
    """
    how = {"k": k, "threshold": threshold, "prune": prune, "share": share, "exact": exact, "order": order}
    queries = queries.select("query_id", F.col("vec").cast("array<double>").alias("vec"))
    if scheme == "filter_tree" and allowed is None:
        size = tree.rows("filter").agg(F.sum(F.col("n") * (tree.parts + 60) + 8 * F.size("heads"))).first()[0] or 0
        if size <= max_shared:
            return _routed(tree, queries, how)
    book, parts, wide, ids = tree.book, tree.parts, code_type(tree.book), None
    joined = allowed is not None and allowed.count() * 8 > max_shared
    if allowed is not None and not joined:
        ids = tree.spark.sparkContext.broadcast(np.sort(np.array([r[0] for r in allowed.select("obj_id").distinct().collect()], np.int64)))

    def meet(small) -> DataFrame:
        if joined:
            every = tree.spark.createDataFrame([(int(q), x.tolist()) for q, x in zip(*small)], "query_id long, vec array<double>")
            return _visit(tree, tree.rows("whole"), _everywhere(tree, every), ["cell"], how, allowed)
        shared = tree.spark.sparkContext.broadcast(small)

        def run(batches):
            qids, vecs = shared.value
            for batch in batches:
                for row in batch.to_pylist():
                    s, far = Slice(row, parts, wide, ids.value if ids else None), row["far_reach" if exact else "far"]
                    for qid, v in zip(qids, vecs):
                        if k or not prune or _gap(v, row["centre"], far) < threshold + EPS:
                            yield _search_slice(s, qid, v, book, how)

        return tree.rows("whole").mapInArrow(run, FOUND)

    blocks = query_blocks(queries, query_bytes)
    first = list(islice(blocks, 2))
    if len(first) < 2:
        return meet(first[0]) if first else tree.spark.createDataFrame([], FOUND)
    path = scratch_path(tree.spark, "scattered")
    for small in chain(first, blocks):
        meet(small).write.mode("append").parquet(path)
    return tree.spark.read.schema(FOUND).parquet(path)


def _gap(v: np.ndarray, centre, far: float) -> float:
    """Least distance from a query to anything in a cell's ball."""
    c = np.asarray(centre)
    return float(np.sqrt(((np.pad(v, (0, len(c) - len(v))) - c) ** 2).sum())) - far


def _everywhere(tree: CodeTree, queries: DataFrame) -> DataFrame:
    cells = tree.rows("whole").select("cell")
    return queries.join(F.broadcast(cells), F.lit(True)).withColumn("bound", F.lit(float("inf")))


def route(tree: CodeTree, queries: DataFrame, how: dict, max_shared: int = MAX_SHARED, bounds: DataFrame | None = None) -> DataFrame:
    """(query_id, vec, cell, bound): the cells a query must visit, by the cells' balls.

    With a range threshold or ``bounds`` (query_id, bound, cell: visited already) those within it;
    for k nearest without bounds the one whose centre is nearest.
    """
    if bounds is not None:
        queries = queries.join(bounds, "query_id")
    n, width = tree.rows("whole").agg(F.count(F.lit(1)), F.max(F.size("centre"))).first()
    if n * (width or 0) * 8 > max_shared:
        return _everywhere(tree, queries.select("query_id", "vec"))
    rows = sorted(tree.rows("whole").select("cell", "centre", "far_reach" if how["exact"] else "far").collect())
    cells, centres, far = np.array([r[0] for r in rows], np.int32), np.array([r[1] for r in rows], np.float64), np.array([r[2] for r in rows])
    shared, limit, bounded = tree.spark.sparkContext.broadcast((cells, centres, far)), how["threshold"], bounds is not None

    def run(batches):
        cells, centres, far = shared.value
        for batch in batches:
            q = matrix(batch.column(1))
            if not len(q) or not len(cells):
                continue
            q = np.pad(q, ((0, 0), (0, centres.shape[1] - q.shape[1])))
            d = np.sqrt(np.maximum((q * q).sum(1)[:, None] - 2 * q @ centres.T + (centres * centres).sum(1), 0))
            if limit is not None:
                bound = np.full(len(q), limit)
                i, c = np.nonzero(d - far < limit + EPS)
            elif bounded:
                bound = batch.column("bound").to_numpy()
                i, c = np.nonzero((d - far <= bound[:, None] + EPS) & (cells[None, :] != batch.column("cell").to_numpy()[:, None]))
            else:
                bound, i, c = np.full(len(q), np.inf), np.arange(len(q)), d.argmin(1)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(i)), batch.column(1).take(pa.array(i)), pa.array(cells[c]), pa.array(bound[i] if limit is None else np.full(len(i), np.inf))], ["query_id", "vec", "cell", "bound"])

    return queries.mapInArrow(run, "query_id long, vec array<double>, cell int, bound double")


def _visit(tree: CodeTree, rows: DataFrame, visits: DataFrame, keys: list[str], how: dict, allowed: DataFrame | None = None) -> DataFrame:
    """Stored rows and the queries that visit them meet on ``keys``; only visited rows travel."""
    book, parts, wide, filtered = tree.book, tree.parts, code_type(tree.book), allowed is not None
    if filtered:
        inside = rows.select("cell", F.explode("members").alias("obj_id")).join(allowed.select("obj_id"), "obj_id", "left_semi")
        visits = visits.withColumn("ok", F.lit(None).cast("long")).unionByName(inside.select("cell", F.col("obj_id").alias("ok")), allowMissingColumns=True)
    rows = rows.drop("machine").join(visits.select(*keys).distinct(), keys, "left_semi")

    def run(stored: pa.Table, asked: pa.Table) -> pa.Table:
        stored, asked, ids, out = stored.to_pylist(), asked.to_pylist(), None, []
        if filtered:
            ids = np.sort(np.array([a["ok"] for a in asked if a["ok"] is not None], np.int64))
            asked = [a for a in asked if a["ok"] is None]
        if stored:
            s = Slice(stored[0], parts, wide, ids)
            out = [_search_slice(s, a["query_id"], np.array(a["vec"]), book, how, a["bound"] if a["bound"] is not None else np.inf) for a in asked]
        return pa.Table.from_batches(out, schema=FOUND_SCHEMA)

    return rows.groupBy(*keys).cogroup(visits.groupBy(*keys)).applyInArrow(run, FOUND)


def _routed(tree: CodeTree, queries: DataFrame, how: dict) -> DataFrame:
    """Every task holds the filter tree; a query runs over it and names the subtrees to visit."""
    book, parts, wide = tree.book, tree.parts, code_type(tree.book)
    shared = tree.spark.sparkContext.broadcast([r.asDict() for r in tree.rows("filter").collect()])
    names = ["query_id", "vec", "cell", "sub", "bound", "obj_id", "dist", "lookups", "visited", "pruned"]
    ddl = "query_id long, vec array<double>, cell int, sub int, bound double, obj_id long, dist double, lookups long, visited long, pruned long"
    schema = pa.schema([("query_id", pa.int64()), ("vec", pa.list_(pa.float64())), ("cell", pa.int32()), ("sub", pa.int32()), ("bound", pa.float64()), *list(FOUND_SCHEMA)[1:6]])

    def run(batches: Iterator[pa.RecordBatch]):
        slices = [(Slice(r, parts, wide), r["heads"], r["ups"]) for r in shared.value]
        for batch in batches:
            for qid, vec in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                table, bound, out = pq.lookup_table(np.array(vec), book), np.inf, []
                scans = []
                for s, heads, ups in slices:
                    scans.append(s.scan(table, bound=bound, **how))
                    bound = min(bound, scans[-1][2])
                for (s, heads, ups), found in zip(slices, scans):
                    nodes, d = found[:2]
                    low = d - (s.reach if how["exact"] else s.radius)[nodes]
                    open_ = set(s.pre[nodes[low <= (bound if how["k"] else how["threshold"]) + EPS] if how["prune"] else nodes].tolist())
                    out += [(qid, vec, s.cell, h, bound, None, None, None, None, None) for h, u in zip(heads, ups) if u < 0 or u in open_]
                    if len(nodes):
                        answer = _found(qid, *s.answer((nodes, d, bound, *found[3:]), how["k"], how["threshold"], how["exact"]), s.cell)
                        out += [(r["query_id"], None, r["cell"], None, None, r["obj_id"], r["dist"], r["lookups"], r["visited"], r["pruned"]) for r in answer.to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*out) if out else [()] * len(names), schema)], schema=schema)

    routed = materialise(queries.mapInArrow(run, ddl), "routed")
    local = routed.where("sub is null").select(*FOUND_SCHEMA.names)
    visits = routed.where("sub is not null").select("cell", "sub", "query_id", "vec", "bound")
    return _visit(tree, tree.rows("subtree"), visits, ["cell", "sub"], how).unionByName(local)


class Raw:
    """Raw vectors of a cell's members, by the node of their code."""

    def __init__(self, s: Slice, ids: np.ndarray, x: np.ndarray, book: np.ndarray, wide):
        at = {c.tobytes(): i for i, c in enumerate(s.code.astype(wide))}
        node = np.array([at.get(c.tobytes(), -1) for c in pq.codes_of(x, book)[0].astype(wide)], np.int64)
        order = np.argsort(node, kind="stable")
        order = order[np.searchsorted(node[order], 0) :]  # an id that is repeated may stand in another cell with another vector
        self.ids, self.x, self.node, self.nodes = ids[order], x[order], node[order], len(s.code)
        self.norm = (self.x * self.x).sum(1)

    def verify(self, kept: np.ndarray, q: np.ndarray, k: int | None, limit: float) -> tuple[np.ndarray, np.ndarray]:
        """(ids, distances) of the kept nodes' vectors: the k nearest up to ``limit``, or all that are nearer than it."""
        ok = np.zeros(self.nodes, bool)
        ok[kept] = True
        rows = np.flatnonzero(ok[self.node])
        x = self.x if len(rows) == len(self.x) else self.x[rows]
        about, room = self.norm[rows] - 2 * (x @ q) + q @ q, 1e-9 * (q @ q + self.norm.max(initial=0.0)) + 1e-12
        cut = limit * limit
        if k and len(rows) > k:
            cut = min(cut, np.partition(about, k - 1)[k - 1])
        rows = rows[about <= cut + room]
        d = np.sqrt(((self.x[rows] - q) ** 2).sum(1))
        if not k:
            return self.ids[rows][d < limit], d[d < limit]
        order = np.lexsort((self.ids[rows], d))[:k]
        return self.ids[rows][order], d[order]


    def verify_many(self, kept: np.ndarray, q: np.ndarray, k: int | None, limit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """``verify`` of many queries: (place of the query, id, distance)."""
        norm = (q * q).sum(1)
        about = np.where(kept[:, self.node], self.norm - 2 * q @ self.x.T + norm[:, None], np.inf)
        cut, room = limit * limit, 1e-9 * (norm + self.norm.max(initial=0.0)) + 1e-12
        if k and about.shape[1] > k:
            cut = np.minimum(cut, np.partition(about, k - 1, axis=1)[:, k - 1])
        at, row = np.nonzero((about <= (cut + room)[:, None]) & (about < np.inf))
        d = np.concatenate([np.empty(0), *[np.sqrt(((self.x[row[c : c + EXACT_ROWS]] - q[at[c : c + EXACT_ROWS]]) ** 2).sum(1)) for c in range(0, len(at), EXACT_ROWS)]])
        if k:
            order = np.lexsort((self.ids[row], d, at))
            at, row, d = at[order], row[order], d[order]
            keep = np.arange(len(at)) - np.searchsorted(at, at) < k
        else:
            keep = d < limit[at]
        return at[keep], self.ids[row[keep]], d[keep]


def _held(tree: CodeTree, base: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(cells, raw vectors of their members), both by (cell, part); a cell of over ``CELL_ROWS`` members has several parts."""
    parts = F.greatest(F.lit(1), F.ceil(F.size("members") / CELL_ROWS)).cast("long")
    rows = tree.rows("whole").drop("machine")
    members = rows.select("cell", parts.alias("parts"), F.explode(F.array_distinct("members")).alias("obj_id"))
    raw = base.where("vec is not null").select("obj_id", F.col("vec").cast("array<double>").alias("vec"))
    held = members.join(raw, "obj_id").select("cell", F.pmod(F.xxhash64("obj_id"), "parts").alias("part"), "obj_id", "vec")
    return rows.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1))), materialise(held, "held")


def _seeded(held: DataFrame, q: np.ndarray, k: int | None) -> np.ndarray:
    """Per query: the k-th distance among a bounded sample of the indexed vectors, which the k-th of all cannot exceed."""
    out = np.full(len(q), np.inf)
    if k and len(q):
        x = matrix(held.orderBy(F.xxhash64("obj_id"), "obj_id").limit(SEEDS).select("vec").toArrow().column(0).combine_chunks())
        if len(x) >= k:
            for lo in range(0, len(q), 512):
                y = q[lo : lo + 512]
                near = np.argpartition((x * x).sum(1) - 2 * y @ x.T, k - 1, axis=1)[:, :k]
                out[lo : lo + 512] = np.sqrt(((x[near] - y[:, None]) ** 2).sum(2)).max(1) + EPS
    return out


def _verified(tree: CodeTree, small: tuple[np.ndarray, np.ndarray], base: DataFrame, how: dict) -> DataFrame:
    """query_id, obj_id, dist by true distance, of queries that every task holds.

    A cell meets the raw vectors of its members, so what its tree leaves is verified where it is
    found: the k nearest of each cell leave a task, and no candidate does.
    """
    cells, held = _held(tree, base)
    k, threshold, prune, book, parts, wide = how["k"], how["threshold"], how["prune"], tree.book, tree.parts, code_type(tree.book)
    shared = tree.spark.sparkContext.broadcast((*small, _seeded(held, small[1], k)))
    schema = pa.schema(list(FOUND_SCHEMA)[:3])

    def run(stored: pa.Table, raw: pa.Table) -> pa.Table:
        out = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))]
        if len(stored) and len(raw):
            row = stored.to_pylist()[0]
            s, x = Slice(row, parts, wide), matrix(raw.column("vec").combine_chunks())
            r = Raw(s, raw.column("obj_id").to_numpy(), x, book, wide)
            asked, limits = shared.value[:2], shared.value[2] if k else np.full(len(shared.value[0]), threshold)
            if len(s.code) <= SMALL and len(asked[0]) > 1:
                gap = np.sqrt(((np.pad(asked[1], ((0, 0), (0, len(row["centre"]) - asked[1].shape[1]))) - row["centre"]) ** 2).sum(1)) - row["far_reach"]
                near = np.flatnonzero((gap <= limits + EPS) | (not prune))
                step = max(1, TILE // max(len(s.code), len(r.ids), book[0].size * parts))
                for lo in range(0, len(near), step):
                    ask = near[lo : lo + step]
                    q = asked[1][ask]
                    tables = np.rint(((book - pq.pad(q, parts)[:, :, None]) ** 2).sum(-1) * pq.SCALE).astype(np.int64)
                    at, obj, dist = r.verify_many(s.scan_many(tables, k, limits[ask], prune), q, k, limits[ask])
                    out.append((asked[0][ask[at]], obj, dist))
                asked = ((), ())
            for qid, v, limit in zip(*asked, limits):
                if prune and _gap(v, row["centre"], row["far_reach"]) > limit + EPS:
                    continue
                nodes, d, bound, _, _ = s.scan(pq.lookup_table(v, book), bound=limit if k else np.inf, **how)
                obj, dist = r.verify(nodes[d - s.err[nodes] <= (bound if k else threshold) + EPS], v, k, limit)
                out.append((np.full(len(obj), qid), obj, dist))
        return pa.table([pa.array(np.concatenate(c)) for c in zip(*out)], schema=schema)

    n = max(1, 2 * cells.count())
    n = min(n, max(64, tree.spark.sparkContext.defaultParallelism * 4))
    keys = ["cell", "part"]  # a number of partitions is given, as few large cells would be put together by their bytes
    return cells.repartition(n, *keys).groupBy(*keys).cogroup(held.repartition(n, *keys).groupBy(*keys)).applyInArrow(run, "query_id long, obj_id long, dist double")


def _met(batches, book: np.ndarray, parts: int, wide, threshold: float, prune: bool, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Answers of sorted rows that follow each other: a cell, the raw vectors of its members, and the queries that visit it."""
    group, s, r, ids, vecs = None, None, None, [], []
    for batch in batches:
        keys = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in ("cell", "part", "turn", "kind")], 1)
        cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), len(keys)]
        for lo, hi in zip(cuts[:-1], cuts[1:]):
            if lo == hi:
                continue
            if group != (group := keys[lo, :3].tolist()):
                s, r, ids, vecs = None, None, [], []
            run, kind = batch.slice(lo, hi - lo), keys[lo, 3]
            if kind == 0:
                s = Slice(run.column("stored")[0].as_py(), parts, wide)
            elif kind == 1:
                ids.append(run.column("id").to_numpy())
                vecs.append(matrix(run.column("vec")))
            elif s is not None and ids:
                r = r or Raw(s, np.concatenate(ids), np.concatenate(vecs), book, wide)
                asked, q = run.column("id").to_numpy(), matrix(run.column("vec"))
                step = max(1, TILE // max(len(s.code), len(r.ids), book[0].size * parts))
                for at in range(0, len(q), step):
                    ask = q[at : at + step]
                    tables, limit = np.rint(((book - pq.pad(ask, parts)[:, :, None]) ** 2).sum(-1) * pq.SCALE).astype(np.int64), np.full(len(ask), threshold)
                    place, obj, dist = r.verify_many(s.scan_many(tables, None, limit, prune), ask, None, limit)
                    yield pa.RecordBatch.from_arrays([pa.array(asked[at + place]), pa.array(obj), pa.array(dist)], schema=schema)


def _within_many(tree: CodeTree, queries: DataFrame, base: DataFrame, how: dict, max_shared: int) -> DataFrame:
    """query_id, obj_id, dist nearer than the threshold, by true distance, of queries that meet the cells in an equi-join.

    The queries that visit a cell are dealt over turns of about ``QUERY_ROWS``, each of which meets the cell and the raw
    vectors of its members. Queries stream through the task, so it holds a cell's part and a tile, and no candidate leaves it.
    """
    cells, held = _held(tree, base)
    visits = route(tree, queries.select("query_id", F.col("vec").cast("array<double>").alias("vec")), how, max_shared)
    turns = max(1, -(-queries.count() // QUERY_ROWS))
    every = F.explode(F.sequence(F.lit(0), F.lit(turns - 1))).alias("turn")
    stored = F.struct(*[c for c in cells.columns if c != "part"])
    kinds = [
        cells.select("cell", "part", every, F.lit(0).alias("kind"), stored.alias("stored")),
        held.select("cell", "part", every, F.lit(1).alias("kind"), F.col("obj_id").alias("id"), "vec"),
        visits.join(F.broadcast(cells.select("cell", "part")), "cell").select("cell", "part", F.pmod(F.xxhash64("query_id"), F.lit(turns)).cast("int").alias("turn"), F.lit(2).alias("kind"), F.col("query_id").alias("id"), "vec"),
    ]
    rows, keys = kinds[0].unionByName(kinds[1], True).unionByName(kinds[2], True), ["cell", "part", "turn"]
    n = min(max(1, 2 * cells.count() * turns), max(64, tree.spark.sparkContext.defaultParallelism * 4))
    book, parts, wide, schema = tree.book, tree.parts, code_type(tree.book), pa.schema(list(FOUND_SCHEMA)[:3])
    met = rows.repartition(n, *keys).sortWithinPartitions(*keys, "kind")
    return met.mapInArrow(lambda it: _met(it, book, parts, wide, how["threshold"], how["prune"], schema), "query_id long, obj_id long, dist double")


def _shared(queries: DataFrame, base: DataFrame | None, how: dict) -> tuple[np.ndarray, np.ndarray] | None:
    """The queries where an exact search of all cells can hold them in every task, else None."""
    if base is None or how.get("scheme", "scatter") != "scatter" or how.get("allowed") is not None:
        return None
    return few(queries, how.get("query_bytes", QUERY_BLOCK_BYTES))


def _how(k: int | None, threshold: float | None, prune=True, share=True, order="near", **_) -> dict:
    return {"k": k, "threshold": threshold, "prune": prune, "share": share, "exact": True, "order": order}


def knn(tree: CodeTree, queries: DataFrame, k: int, base: DataFrame | None = None, **how) -> DataFrame:
    """query_id, obj_id, dist, rank by code distance; with ``base`` exact answers, verified on the raw vectors.

    A query table too large to share visits the cell of its nearest centre first, and then the
    cells that its bound still reaches. ``base`` is the table that the index holds.
    """
    if (small := _shared(queries, base, how)) is not None:
        return rank_top(_verified(tree, small, base, _how(k, None, **how)), k)

    def best(found):
        found = found.where("obj_id >= 0").select("query_id", "obj_id", "dist")
        return pq.refine(found, base, queries, k) if base is not None else rank_top(found, k)

    if how.get("scheme", "scatter") == "scatter" and how.get("allowed") is None and few(queries, how.get("query_bytes", QUERY_BLOCK_BYTES)) is None:
        return _knn_many(tree, queries, k, base, best, **how)
    return best(scan(tree, queries, k=k, exact=base is not None, **how))


def _knn_many(tree, queries, k, base, best, prune=True, share=True, max_shared=MAX_SHARED, order="near", **_) -> DataFrame:
    how = {"k": k, "threshold": None, "prune": prune, "share": share, "exact": base is not None, "order": order}
    asked = queries.select("query_id", F.col("vec").cast("array<double>").alias("vec"))
    visits = materialise(route(tree, asked, how, max_shared), "visits")
    first = materialise(best(_visit(tree, tree.rows("whole"), visits, ["cell"], how)).select("query_id", "obj_id", "dist"), "first")
    full = first.groupBy("query_id").agg(F.max("dist").alias("d"), F.count(F.lit(1)).alias("n"))
    home = visits.groupBy("query_id").agg(F.max("cell").alias("cell"), F.count(F.lit(1)).alias("cells"))
    bounds = home.where("cells = 1").join(full, "query_id", "left").select("query_id", "cell", F.when(F.col("n") >= k, F.col("d")).otherwise(F.lit(float("inf"))).alias("bound"))
    more = _visit(tree, tree.rows("whole"), route(tree, asked, how, max_shared, bounds), ["cell"], how)
    return rank_top(first.unionByName(best(more).select("query_id", "obj_id", "dist")), k)


def within(tree: CodeTree, queries: DataFrame, threshold: float, base: DataFrame | None = None, **how) -> DataFrame:
    """query_id, obj_id, dist nearer than the threshold; with ``base`` (the table that the index holds) by true distance."""
    if (small := _shared(queries, base, how)) is not None:
        return _verified(tree, small, base, _how(None, threshold, **how))
    if base is not None and how.get("scheme", "scatter") == "scatter" and how.get("allowed") is None:
        return _within_many(tree, queries, base, _how(None, threshold, **how), how.get("max_shared", MAX_SHARED))
    found = scan(tree, queries, threshold=threshold, exact=base is not None, **how).where("obj_id >= 0").select("query_id", "obj_id", "dist")
    if base is None:
        return found
    from hdvec.functions.metrics import l2

    full = found.select("query_id", "obj_id").join(base.select("obj_id", "vec"), "obj_id").join(queries.select("query_id", F.col("vec").alias("q")), "query_id")
    return full.select("query_id", "obj_id", l2("vec", "q").alias("dist")).where(F.col("dist") < threshold)


def join(tree: CodeTree, left: DataFrame, base: DataFrame, threshold: float, **how) -> DataFrame:
    """l_id, r_id, dist: every row of ``left`` as a range search of the index over ``base``, verified on the raw vectors.

    ``left`` the same table as ``base``: each pair twice and each row with itself; ``self_join`` gives pairs once.
    """
    found = within(tree, left.withColumnRenamed("obj_id", "query_id"), threshold, base, **how)
    return found.withColumnsRenamed({"query_id": "l_id", "obj_id": "r_id"})


def self_join(tree: CodeTree, base: DataFrame, threshold: float, **how) -> DataFrame:
    """l_id < r_id, dist of all pairs nearer than the threshold."""
    return join(tree, base, base, threshold, **how).where("l_id < r_id")


def knn_join(tree: CodeTree, left: DataFrame, base: DataFrame, k: int, own: bool = False, **how) -> DataFrame:
    """l_id, r_id, dist, rank: the k partners of every row of ``left``, verified on the raw vectors; ``own``: left is base, others count."""
    found = knn(tree, left.withColumnRenamed("obj_id", "query_id"), k + own, base, **how)
    if own:
        found = rank_top(found.where("query_id <> obj_id").drop("rank"), k)
    return found.withColumnsRenamed({"query_id": "l_id", "obj_id": "r_id"})


def groupby(tree: CodeTree, base: DataFrame, threshold: float, **how) -> DataFrame:
    """obj_id, cluster_id: clusters that grow by range searches through the index."""
    from hdvec.operators.search import groupby_pairs

    return groupby_pairs(base, self_join(tree, base, threshold, **how))


def counters(tree: CodeTree, queries: DataFrame, machines: int | None = None, **how) -> DataFrame:
    """query_id, lookups, visited, pruned, contacts (cells or subtrees that answered), distances returned.

    With ``machines`` contacts are the machines whose cells answered, as ``place_cells`` deals them.
    """
    sums = [F.sum(c).alias(c) for c in ("lookups", "visited", "pruned")]
    found, contacts = scan(tree, queries, **how), F.sum((F.col("visited") > 0).cast("int"))
    if machines:
        found = found.join(F.broadcast(place_cells(tree, machines)), "cell")
        contacts = F.count_distinct(F.when(F.col("visited") > 0, F.col("machine")))
    return found.groupBy("query_id").agg(*sums, contacts.alias("contacts"), F.sum((F.col("obj_id") >= 0).cast("int")).alias("returned"))


def machines_contacted(tree: CodeTree, queries: DataFrame, k: int) -> DataFrame:
    """query_id, coordinator, subtrees, machines: what the filter tree sends a query to, of the machines that hold subtrees."""
    routed = visits(tree, queries, k).join(tree.rows("subtree").select("cell", "sub", "machine"), ["cell", "sub"])
    n = tree.rows("subtree").agg(F.count_distinct("machine")).first()[0] or 1
    return routed.groupBy("query_id").agg(F.count(F.lit(1)).alias("subtrees"), F.count_distinct("machine").alias("machines")).withColumn("coordinator", coordinator(F.col("query_id"), n))


def visits(tree: CodeTree, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, cell, sub): the subtrees that the filter tree sends each query to."""
    how = {"k": k, "threshold": None, "prune": True, "share": True, "exact": False, "order": "near"}
    book, parts, wide = tree.book, tree.parts, code_type(tree.book)
    shared = tree.spark.sparkContext.broadcast([r.asDict() for r in tree.rows("filter").collect()])

    def run(batches):
        slices = [(Slice(r, parts, wide), r["heads"], r["ups"]) for r in shared.value]
        for batch in batches:
            out = []
            for qid, vec in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                table, bound = pq.lookup_table(np.array(vec), book), np.inf
                for s, heads, ups in slices:
                    nodes, d, bound, _, _ = s.scan(table, bound=bound, **how)
                    open_ = set(s.pre[nodes[d - s.radius[nodes] <= bound + EPS]].tolist())
                    out += [(qid, s.cell, h) for h, u in zip(heads, ups) if u < 0 or u in open_]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate((pa.int64(), pa.int32(), pa.int32()))], ["query_id", "cell", "sub"])

    return queries.select("query_id", F.col("vec").cast("array<double>")).mapInArrow(run, "query_id long, cell int, sub int")


def coordinator(query_id, machines: int, seed: int = 2654435761):
    """Column: the machine that merges a query's partial answers."""
    return F.pmod(F.shiftright(query_id.cast("long") * F.lit(seed) % F.lit(1 << 32), 8), F.lit(machines)).cast("int")


def place_cells(tree: CodeTree, machines: int) -> DataFrame:
    """cell, machine: the cells dealt over the machines, largest first in turn; a table may have more cells than machines."""
    turn = F.row_number().over(Window.orderBy(F.desc("n"), "cell")) - 1
    return tree.rows("whole").select("cell", "n").select("cell", F.pmod(turn, F.lit(machines)).alias("machine"))


def place_subtrees(tree: CodeTree) -> DataFrame:
    """cell, subtree, n, machine: where the build put each subtree, largest first in turn."""
    return tree.rows("subtree").select("cell", F.col("sub").alias("subtree"), F.col("n").cast("long").alias("n"), "machine")
