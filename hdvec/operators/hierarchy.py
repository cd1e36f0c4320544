"""Hierarchical k-means, cluster statistics and index upkeep by merging and splitting.

A cluster's statistics (n, sum of vectors, sum of squared norms) are additive, so inserts and
deletes only touch the batch. Members: (cluster_id, obj_id, vec).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hdvec.functions.metrics import l2
from hdvec.operators.pq import lloyd
from hdvec.operators.search import matrix
from hdvec.plans.scratch import materialise

SAMPLE = 20_000


def cluster_stats(members: DataFrame) -> DataFrame:
    """cluster_id, n, lin, sq: partial sums before one small shuffle."""
    by_dim = members.select("cluster_id", F.posexplode("vec").alias("i", "x")).groupBy("cluster_id", "i").agg(F.sum(F.col("x").cast("double")).alias("s"), F.sum(F.pow(F.col("x").cast("double"), 2)).alias("q"), F.count(F.lit(1)).alias("n"))
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("i", "s"))), lambda x: x["s"])
    return by_dim.groupBy("cluster_id").agg(F.max("n").alias("n"), ordered.alias("lin"), F.sum("q").alias("sq"))


def centroid(lin="lin", n="n"):
    return F.transform(F.col(lin), lambda x: x / F.col(n))


def variance(lin="lin", sq="sq", n="n"):
    """Mean squared distance to the centroid."""
    return F.col(sq) / F.col(n) - F.aggregate(F.transform(F.col(lin), lambda x: F.pow(x / F.col(n), 2)), F.lit(0.0), lambda a, x: a + x)


def add_stats(stats: DataFrame, delta: DataFrame, sign: int = 1) -> DataFrame:
    """Statistics after a batch; emptied clusters are dropped."""
    signed = delta.select("cluster_id", (F.lit(sign) * F.col("n")).alias("n"), F.transform("lin", lambda x: F.lit(sign) * x).alias("lin"), (F.lit(sign) * F.col("sq")).alias("sq"))
    both = stats.select("cluster_id", "n", "lin", "sq").unionByName(signed)
    sums = both.select("cluster_id", "n", "sq", F.posexplode("lin").alias("i", "s")).groupBy("cluster_id", "i").agg(F.sum("s").alias("s"), F.sum("n").alias("n"), F.sum("sq").alias("sq"))
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("i", "s"))), lambda x: x["s"])
    return sums.groupBy("cluster_id").agg(F.max("n").alias("n"), ordered.alias("lin"), F.max("sq").alias("sq")).where("n > 0")


def assign(df: DataFrame, centres: list[tuple[int, list[float]]]) -> DataFrame:
    """cluster_id of the nearest centre (the first of equals) beside each row's obj_id, vec. Centres are cluster summaries."""
    spark = df.sparkSession
    shared = spark.sparkContext.broadcast((np.array([c[0] for c in centres]), np.array([c[1] for c in centres], float)))

    def run(batches):
        ids, c = shared.value
        for batch in batches:
            x = matrix(batch.column(1))
            near = ids[np.stack([((x - v) ** 2).sum(1) for v in c]).argmin(0)] if len(x) else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(near, pa.int64()), batch.column(0), batch.column(1)], ["cluster_id", "obj_id", "vec"])

    return df.select("obj_id", F.col("vec").cast("array<double>")).mapInArrow(run, "cluster_id long, obj_id long, vec array<double>")


def build_hierarchy(df: DataFrame, branch: int = 4, max_leaf: int = 100, max_depth: int | None = None, seed: int = 3) -> tuple[list[dict], DataFrame]:
    """(tree nodes: cluster_id, parent_id, level, centroid, n, is_leaf; members of the leaves).

    Level by level: centres of each cluster that is too large are fitted on a bounded sample of
    it, and all its members are dealt out in one pass. The driver holds cluster summaries only.
    Without ``max_depth`` a leaf has over ``max_leaf`` members only if its sample is one point;
    ``branch`` 2 gives the binary tree.
    """
    members = materialise(df.select(F.lit(0).cast("long").alias("cluster_id"), "obj_id", F.col("vec").cast("array<double>").alias("vec")), "members")
    nodes: dict[int, dict] = {}
    level, open_ = 0, {0: -1}
    while open_:
        stats = members.where(F.col("cluster_id").isin(*open_)).transform(cluster_stats).select("cluster_id", "n", centroid().alias("c")).collect()
        for r in stats:
            nodes[r[0]] = {"cluster_id": r[0], "parent_id": open_[r[0]], "level": level, "centroid": r[2], "n": r[1], "is_leaf": True}
        big = {r[0]: r[1] for r in stats if r[1] > max_leaf} if max_depth is None or level < max_depth else {}
        if not big:
            break
        share = F.create_map(*[F.lit(x) for c, n in big.items() for x in (c, int(min(1.0, SAMPLE / n) * (1 << 30)))])
        sample = members.where(F.pmod(F.xxhash64("obj_id"), F.lit(1 << 30)) < share[F.col("cluster_id")])

        def fit(pdf: pd.DataFrame) -> pd.DataFrame:
            x = np.stack(pdf.sort_values("obj_id")["vec"]).astype(float)
            c = np.unique(lloyd(x, min(branch, len(x)), 12, seed), axis=0)
            return pd.DataFrame({"cluster_id": int(pdf["cluster_id"].iloc[0]), "c": c.tolist()})

        fitted = sample.groupBy("cluster_id").applyInPandas(fit, "cluster_id long, c array<double>").collect()
        children: dict[int, list] = {}
        for parent, c in sorted(fitted):
            children.setdefault(parent, []).append(c)
        open_, table, fresh = {}, {}, max(nodes) + 1
        for parent, cs in children.items():
            if len(cs) > 1:  # equal points cannot be split
                nodes[parent]["is_leaf"] = False
                table[parent] = (np.arange(fresh, fresh + len(cs)), np.array(cs))
                open_.update({i: parent for i in range(fresh, fresh + len(cs))})
                fresh += len(cs)
        shared = df.sparkSession.sparkContext.broadcast(table)

        def deal(batches, shared=shared):
            for batch in batches:
                old, x = batch.column(0).to_numpy().copy(), matrix(batch.column(2))
                new = old.copy()
                for parent, (ids, c) in shared.value.items():
                    at = np.flatnonzero(old == parent)
                    if len(at):
                        new[at] = ids[np.stack([((x[at] - v) ** 2).sum(1) for v in c]).argmin(0)]
                yield pa.RecordBatch.from_arrays([pa.array(new), batch.column(1), batch.column(2)], ["cluster_id", "obj_id", "vec"])

        members = materialise(members.mapInArrow(deal, members.schema), "members")
        level += 1
    return list(nodes.values()), members


def descend(x: np.ndarray, nodes: list[dict]) -> int:
    """Leaf reached by always taking the nearest child."""
    kids: dict[int, list[dict]] = {}
    for n in nodes:
        kids.setdefault(n["parent_id"], []).append(n)
    at = kids[-1][0]
    while at["cluster_id"] in kids:
        at = min(kids[at["cluster_id"]], key=lambda n: (float(((np.array(n["centroid"]) - x) ** 2).sum()), n["cluster_id"]))
    return at["cluster_id"]


def plan_merges(stats: DataFrame, min_n: int) -> DataFrame:
    """cluster_id, n, partner: clusters under ``min_n`` and their nearest sibling (smaller id of equals). Needs parent_id."""
    s = stats.withColumn("c", centroid())
    other = s.select(F.col("parent_id"), F.col("cluster_id").alias("partner"), F.col("c").alias("pc"))
    near = s.where(F.col("n") < min_n).join(other, "parent_id").where("partner <> cluster_id")
    return near.groupBy("cluster_id", "n").agg(F.min(F.struct(l2("c", "pc").alias("d"), "partner"))["partner"].alias("partner"))


def plan_splits(stats: DataFrame, v_max: float, n_split: int) -> DataFrame:
    """cluster_id, n, variance: over ``v_max`` and with more than ``n_split`` members."""
    return stats.withColumn("variance", variance()).where((F.col("variance") > v_max) & (F.col("n") > n_split)).select("cluster_id", "n", "variance")


def apply_merges(members: DataFrame, plan: DataFrame) -> DataFrame:
    """The smaller of each pair joins the other; one merge a cluster and round, so no chains form."""
    pairs = plan.select("cluster_id", "partner", F.least("cluster_id", "partner").alias("a"), F.greatest("cluster_id", "partner").alias("b"))
    rank = F.row_number().over(Window.partitionBy("a").orderBy("n", "cluster_id"))
    once = plan.join(pairs.select("cluster_id", "a"), "cluster_id").withColumn("r", rank).where("r = 1").select("cluster_id", "partner")
    free = once.join(once.select(F.col("cluster_id").alias("partner"), F.col("partner").alias("back")), "partner", "left").where("back is null or cluster_id < partner").select("cluster_id", "partner")
    free = free.join(free.select(F.col("cluster_id").alias("partner")), "partner", "left_anti")
    return members.join(F.broadcast(free), "cluster_id", "left").withColumn("cluster_id", F.coalesce("partner", "cluster_id")).drop("partner")


def apply_splits(members: DataFrame, plan: DataFrame, first_id: int, iters: int = 10) -> DataFrame:
    """Two-means of each planned cluster from two far-apart members; both halves get new ids.

    The start and centres come from a bounded sample; all members are then dealt out.
    """
    ids = [r[0] for r in plan.select("cluster_id").orderBy("cluster_id").collect()]
    if not ids:
        return members
    numbers = {c: first_id + 2 * i for i, c in enumerate(ids)}

    def fit(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("obj_id").head(SAMPLE)
        x, c = np.stack(pdf["vec"]).astype(float), int(pdf["cluster_id"].iloc[0])
        a = x[((x - x.mean(0)) ** 2).sum(1).argmax()]
        b = x[((x - a) ** 2).sum(1).argmax()]
        for _ in range(iters):
            left = ((x - a) ** 2).sum(1) <= ((x - b) ** 2).sum(1)
            if left.all():
                break
            a, b = x[left].mean(0), x[~left].mean(0)
        return pd.DataFrame({"cluster_id": c, "a": [a.tolist()], "b": [b.tolist()]})

    total = {r[0]: r[1] for r in members.where(F.col("cluster_id").isin(ids)).groupBy("cluster_id").count().collect()}
    share = F.create_map(*[F.lit(x) for c, n in total.items() for x in (c, int(min(1.0, SAMPLE / n) * (1 << 30)))])
    sample = members.where(F.col("cluster_id").isin(ids) & (F.pmod(F.xxhash64("obj_id"), F.lit(1 << 30)) < share[F.col("cluster_id")]))
    halves = sample.groupBy("cluster_id").applyInPandas(fit, "cluster_id long, a array<double>, b array<double>")
    number = F.create_map(*[F.lit(x) for c, n in numbers.items() for x in (c, n)])[F.col("cluster_id")]
    dealt = members.join(F.broadcast(materialise(halves, "halves")), "cluster_id", "left")
    side = F.when(F.col("a").isNull(), F.col("cluster_id")).otherwise(number + F.when(l2("vec", "a") <= l2("vec", "b"), 0).otherwise(1))
    return dealt.withColumn("cluster_id", side.cast("long")).drop("a", "b")


def maintain(members: DataFrame, batch: DataFrame, min_n: int, v_max: float, n_split: int, max_rounds: int = 60) -> tuple[DataFrame, set[int]]:
    """Insert a batch (obj_id, vec), then split and merge flat clusters until nothing is due.

    Returns (members, ids of clusters whose codes must be rebuilt: those that received rows or
    changed in any round and still exist); all others are untouched. A split is due only for these.
    """
    before = {r[0]: r[1:] for r in cluster_stats(members).select("cluster_id", "n", centroid().alias("c")).collect()}
    added = assign(batch, [(c, list(r[1])) for c, r in sorted(before.items())])
    members = materialise(members.select("cluster_id", "obj_id", F.col("vec").cast("array<double>").alias("vec")).unionByName(added), "members")
    touched: set[int] = {r[0] for r in added.select("cluster_id").distinct().collect()}
    for _ in range(max_rounds):
        stats = materialise(cluster_stats(members).withColumn("parent_id", F.lit(0)), "stats")
        splits = plan_splits(stats, v_max, n_split)
        due = {r[0] for r in splits.select("cluster_id").collect()} & touched
        merges = plan_merges(stats, min_n).where(~F.col("cluster_id").isin(list(due) or [-1]))
        if not due and merges.isEmpty():
            break
        top = stats.agg(F.max("cluster_id")).first()[0]
        after = materialise(apply_merges(apply_splits(members, splits.where(F.col("cluster_id").isin(list(due) or [-1])), top + 1), merges), "members")
        moved = members.withColumnRenamed("cluster_id", "old").join(after.select("obj_id", "cluster_id"), "obj_id").where("old <> cluster_id").select("cluster_id").distinct()
        left = {r[0] for r in after.select("cluster_id").distinct().collect()}
        touched = (touched | {r[0] for r in moved.collect()}) & left
        members = after
    else:
        raise RuntimeError(f"clusters did not settle in {max_rounds} rounds")
    return members, touched
