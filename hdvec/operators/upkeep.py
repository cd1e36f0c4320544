"""An index that follows its data: cluster hierarchy, codebook from its leaves, a code tree per leaf.

Vectors live in the leaves of a k-means hierarchy; a leaf is a cell of the code tree. A batch of
inserts and deletes changes the members of some leaves. A leaf with fewer than ``min_n`` members
joins its nearest sibling leaf, one with more than ``n_split`` members and a variance over
``v_max`` becomes an inner node with two leaves, until nothing is due; then the old and new data
of the changed leaves, and of no other, are encoded and laid out again.

Versions. Each batch writes the members and cells of changed leaves into a folder of its number,
and then a manifest (leaf -> folder). The newest complete manifest is the index: a reader keeps
the one it opened, and a batch that is run again writes the same number from the same parent.

The driver holds cluster summaries (a vector and three numbers per node), never members.

Special inputs: null vectors must be removed before; an id that is inserted again is another
member until it is deleted (a delete takes all of an id, before the batch's inserts); deleting
unknown ids does nothing; emptied leaves and inner nodes go, a lone child takes its parent's
place, the last leaf stays; an empty batch makes a version without changes; ties of distances go
to the smaller cluster id; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hdvec.operators import codetree, hierarchy, pq
from hdvec.operators.search import matrix
from hdvec.plans.scratch import materialise, scratch_path

MEMBERS = "cluster_id long, obj_id long, vec array<double>"


def leaf_codebook(nodes: list[dict], parts: int, k: int, iters: int = 15, seed: int = 1) -> np.ndarray:
    """Codebook [parts, centroids, length]: k-means per part over the centroids of the hierarchy's leaves."""
    leaves = np.array([n["centroid"] for n in sorted(nodes, key=lambda n: n["cluster_id"]) if n["is_leaf"]], np.float64)
    y = pq.pad(leaves, parts)
    return np.stack([pq.lloyd(y[:, m], min(k, len(y)), iters, seed + m) for m in range(parts)])


def descend(df: DataFrame, nodes: list[dict], best: bool = False) -> DataFrame:
    """cluster_id of the leaf of each vector: by the nearest child level by level, or (``best``) the nearest leaf of all."""
    kids: dict[int, list[tuple[int, list[float]]]] = {}
    for n in sorted(nodes, key=lambda n: n["cluster_id"]):
        if not best or n["is_leaf"]:
            kids.setdefault(-1 if best else n["parent_id"], []).append((n["cluster_id"], n["centroid"]))
    table = {p: (np.array([c for c, _ in x]), np.array([v for _, v in x], np.float64)) for p, x in kids.items()}
    shared = df.sparkSession.sparkContext.broadcast(table)

    def run(batches):
        for batch in batches:
            x = matrix(batch.column(1))
            at = np.full(len(x), -1)
            while len(x):
                inner = [p for p in np.unique(at).tolist() if p in shared.value]
                for p in inner:
                    rows, (ids, c) = np.flatnonzero(at == p), shared.value[p]
                    at[rows] = ids[np.stack([((x[rows] - v) ** 2).sum(1) for v in c]).argmin(0)]
                if not inner or best:
                    break
            yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), batch.column(0), batch.column(1)], ["cluster_id", "obj_id", "vec"])

    return df.select("obj_id", F.col("vec").cast("array<double>")).mapInArrow(run, MEMBERS)


@dataclass
class LeafTree(codetree.CodeTree):
    """The code tree of one version: each leaf's rows from the folder its manifest names."""

    owner: dict = field(default_factory=dict)  # folder -> leaves

    def rows(self, kind: str) -> DataFrame:
        out = None
        for folder, leaves in sorted(self.owner.items()):
            part = codetree.CodeTree(self.spark, f"{folder}/tree", self.book, self.parts).rows(kind).where(F.col("cell").isin(leaves))
            out = part if out is None else out.unionByName(part)
        return self.spark.createDataFrame([], codetree.ROWS) if out is None else out


@dataclass
class VectorIndex:
    spark: SparkSession
    folder: str
    book: np.ndarray
    version: int
    nodes: dict  # cluster_id -> cluster_id, parent_id, level, centroid, n, variance, is_leaf
    owner: dict  # leaf -> number of the version that wrote it
    report: dict

    def tree(self) -> LeafTree:
        by: dict[str, list[int]] = {}
        for leaf, v in self.owner.items():
            by.setdefault(f"{self.folder}/v{v}", []).append(leaf)
        return LeafTree(self.spark, self.folder, self.book, len(self.book), by)

    def members(self, leaves=None) -> DataFrame:
        """cluster_id, obj_id, vec of all leaves or of some."""
        by: dict[int, list[int]] = {}
        for leaf, v in self.owner.items():
            if leaves is None or leaf in leaves:
                by.setdefault(v, []).append(leaf)
        out = self.spark.createDataFrame([], MEMBERS)
        for v, some in sorted(by.items()):
            out = out.unionByName(self.spark.read.schema(MEMBERS).parquet(f"{self.folder}/v{v}/members").where(F.col("cluster_id").isin(some)))
        return out

    def leaves(self) -> list[dict]:
        return [n for _, n in sorted(self.nodes.items()) if n["is_leaf"]]

    # --- changes -----------------------------------------------------------------------------

    def update(self, inserts: DataFrame | None, deletes: DataFrame | None, min_n: int, v_max: float, n_split: int, version: int | None = None) -> VectorIndex:
        """The next version. ``inserts``: obj_id, vec; ``deletes``: obj_id."""
        nodes, before = {i: dict(n) for i, n in self.nodes.items()}, self.members()
        added = None if inserts is None else materialise(descend(inserts, list(nodes.values())), "added")
        gone = None if deletes is None else materialise(before.join(deletes.select("obj_id").distinct(), "obj_id", "left_semi").select("cluster_id", "obj_id"), "gone")
        touched = {r[0] for part in (added, gone) if part is not None for r in part.select("cluster_id").distinct().collect()}
        old = {i: (nodes[i]["n"], nodes[i]["variance"]) for i in touched}
        rows = self.members(touched)
        if gone is not None:
            rows = rows.join(gone.select("obj_id").distinct(), "obj_id", "left_anti").select("cluster_id", "obj_id", "vec")
        rows = materialise(rows if added is None else rows.unionByName(added), "members")
        n_split_done = n_merge_done = 0
        while True:
            touched = self._measure(nodes, rows, touched)
            due = {i for i in touched if nodes[i]["n"] > n_split and nodes[i]["variance"] > v_max}
            if due:
                plan = self.spark.createDataFrame([(i,) for i in sorted(due)], "cluster_id long")
                first = max(nodes) + 1
                rows = materialise(hierarchy.apply_splits(rows, plan, first), "members")
                for k, i in enumerate(sorted(due)):
                    nodes[i]["is_leaf"] = False
                    for c in (first + 2 * k, first + 2 * k + 1):
                        nodes[c] = {"cluster_id": c, "parent_id": i, "level": nodes[i]["level"] + 1, "centroid": nodes[i]["centroid"], "n": 0, "variance": 0.0, "is_leaf": True}
                        touched.add(c)
                touched -= due
                n_split_done += len(due)
                continue
            pairs = _merges(nodes, min_n, touched)
            if not pairs:
                break
            fresh = {p for pair in pairs for p in pair} - touched
            if fresh:
                rows = rows.unionByName(self.members(fresh))
                touched |= fresh
            number = F.create_map(*[F.lit(x) for a, b in pairs for x in (a, b)])[F.col("cluster_id")]
            rows = materialise(rows.withColumn("cluster_id", F.coalesce(number, F.col("cluster_id")).cast("long")), "members")
            for a, _ in pairs:
                touched.discard(a)
                _drop(nodes, a)
            n_merge_done += len(pairs)
        number = self.version + 1 if version is None else version
        owner = {i: v for i, v in self.owner.items() if i in nodes and nodes[i]["is_leaf"] and i not in touched} | {i: number for i in touched}
        report = {"touched": len(touched), "split": n_split_done, "merged": n_merge_done, "encoded": rows.count(), "total": sum(n["n"] for n in nodes.values() if n["is_leaf"]), "before": old, "after": {i: (nodes[i]["n"], nodes[i]["variance"]) for i in touched}}
        return _write(VectorIndex(self.spark, self.folder, self.book, number, nodes, owner, report), rows)

    def _measure(self, nodes: dict, rows: DataFrame, touched: set) -> set:
        """Sizes, centroids and variances of the touched leaves; emptied ones go, but for the last."""
        stats = hierarchy.cluster_stats(rows).select("cluster_id", "n", hierarchy.centroid().alias("c"), hierarchy.variance().alias("v")).collect()
        found = {r[0] for r in stats}
        for i, n, c, v in stats:
            nodes[i].update(n=n, centroid=list(c), variance=max(0.0, v))
        for i in sorted(touched - found):
            if sum(x["is_leaf"] for x in nodes.values()) > 1:
                _drop(nodes, i)
                touched.discard(i)
            else:
                nodes[i].update(n=0, variance=0.0)
        return {i for i in touched if i in nodes}

    def rebuild(self, folder: str | None = None, **how) -> VectorIndex:
        """Everything anew from all members: the baseline that upkeep is measured against."""
        return build(self.members().select("obj_id", "vec"), folder=folder, parts=len(self.book), **how)


def _drop(nodes: dict, leaf: int) -> None:
    """Remove a leaf; an inner node left without children goes too, a lone child takes its parent's place."""
    parent = nodes.pop(leaf)["parent_id"]
    while parent in nodes:
        kids = [n for n in nodes.values() if n["parent_id"] == parent]
        if len(kids) > 1:
            return
        above = nodes.pop(parent)["parent_id"]
        if kids:
            kids[0]["parent_id"] = above
            return
        parent = above


def _merges(nodes: dict, min_n: int, touched: set) -> list[tuple[int, int]]:
    """(leaf, partner): small touched leaves and their nearest sibling leaf; no leaf stands in two pairs."""
    used, out = set(), []
    for i in sorted((i for i in touched if nodes[i]["n"] < min_n), key=lambda i: (nodes[i]["n"], i)):
        near = [n for n in nodes.values() if n["is_leaf"] and n["parent_id"] == nodes[i]["parent_id"] and n["cluster_id"] != i]
        if i in used or not near:
            continue
        c = np.array(nodes[i]["centroid"])
        to = min(near, key=lambda n: (float(((np.array(n["centroid"]) - c) ** 2).sum()), n["cluster_id"]))["cluster_id"]
        if to not in used:
            used |= {i, to}
            out.append((i, to))
    return out


def _write(index: VectorIndex, rows: DataFrame) -> VectorIndex:
    """Members and cells of the changed leaves, then the manifest."""
    spark, at = index.spark, f"{index.folder}/v{index.version}"
    rows.select("cluster_id", "obj_id", F.col("vec").cast("array<double>").alias("vec")).repartition("cluster_id").sortWithinPartitions("cluster_id").write.mode("overwrite").parquet(f"{at}/members")
    stored = spark.read.schema(MEMBERS).parquet(f"{at}/members")
    codetree.build(stored.select("obj_id", "vec", F.col("cluster_id").alias("cell")), index.book, path=f"{at}/tree", max_cell=1 << 40)
    fields = ["cluster_id", "parent_id", "level", "n", "variance", "is_leaf", "centroid"]
    table = [tuple(n[f] if f != "centroid" else [float(x) for x in n[f]] for f in fields) + (index.owner.get(i),) for i, n in index.nodes.items()]
    ddl = "cluster_id long, parent_id long, level int, n long, variance double, is_leaf boolean, centroid array<double>, version long"
    spark.createDataFrame(table, ddl).withColumn("book", F.lit(None) if index.version else F.array(*[F.lit(float(x)) for x in index.book.ravel()])).withColumn("book", F.col("book").cast("array<double>")).coalesce(1).write.mode("overwrite").parquet(f"{index.folder}/manifest/v={index.version}")
    return index


def build(df: DataFrame, branch: int = 4, max_leaf: int = 100, parts: int = 8, centroids: int = 16, folder: str | None = None) -> VectorIndex:
    """Hierarchy, codebook from its leaves, one cell of the code tree per leaf."""
    spark = df.sparkSession
    found, members = hierarchy.build_hierarchy(df, branch, max_leaf)
    members = members.select("cluster_id", "obj_id", "vec")
    spread = {r[0]: r[1] for r in hierarchy.cluster_stats(members).select("cluster_id", hierarchy.variance()).collect()}
    nodes = {n["cluster_id"]: {**n, "variance": max(0.0, spread.get(n["cluster_id"], 0.0))} for n in found}
    owner = {i: 0 for i, n in nodes.items() if n["is_leaf"]}
    index = VectorIndex(spark, folder or scratch_path(spark, "index"), leaf_codebook(found, parts, centroids), 0, nodes, owner, {"touched": len(owner), "split": 0, "merged": 0, "encoded": sum(n["n"] for n in found if n["is_leaf"]), "before": {}, "after": {}})
    return _write(index, members)


def load(spark: SparkSession, folder: str, parts: int, version: int | None = None) -> VectorIndex:
    """The newest (or a named) complete version of a stored index."""
    every = spark.read.parquet(f"{folder}/manifest")
    first, number = every.where("v = 0").first(), every.agg(F.max("v")).first()[0] if version is None else version
    rows = every.where(F.col("v") == number).collect()
    width = -(-len(rows[0]["centroid"]) // parts)
    book = np.array(first["book"]).reshape(parts, -1, width)
    nodes = {r["cluster_id"]: {f: r[f] for f in ("cluster_id", "parent_id", "level", "n", "variance", "is_leaf", "centroid")} for r in rows}
    return VectorIndex(spark, folder, book, number, nodes, {r["cluster_id"]: r["version"] for r in rows if r["is_leaf"]}, {})


def follow(stream: DataFrame, index: VectorIndex, min_n: int, v_max: float, n_split: int) -> VectorIndex:
    """Insert a stream of (obj_id, vec): one version per batch, with merges, splits and rebuilt leaves.

    Batch b writes version b + 1 from version b, so a batch that runs again after a failure
    overwrites its own version.
    """
    spark, folder, parts = index.spark, index.folder, len(index.book)

    def step(batch: DataFrame, number: int) -> None:
        base = load(spark, folder, parts, index.version + number)
        base.update(batch, None, min_n, v_max, n_split, version=index.version + number + 1)

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return load(spark, folder, parts)
