"""Queries over several stores: decomposition, strategies, and a cost-based order.

A predicate is a tree of ``And``, ``Or``, ``Not`` and leaves; a leaf asks one store and yields object
ids. Conjunctions intersect (semi-joins), disjunctions unite, negation is an anti-join.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.operators import search

SCAN, POST, MULTIPLY = 1.0, 0.5, 0.02  # cost units per row, posting and coordinate
SAMPLE = 1000


@dataclass
class Relational:
    """SQL condition on a table that carries obj_id."""

    table: DataFrame
    condition: str

    def ids(self) -> DataFrame:
        return self.table.where(self.condition).select("obj_id").distinct()

    def estimate(self, sample: int | None = SAMPLE) -> tuple[int, float]:
        """Rows by the condition's share of a sample of about ``sample`` rows (None: all); cost of a scan."""
        n = self.table.count()  # of stored tables from the footers
        step = max(1, n // sample) if sample else 1
        return self.table.where(F.pmod(F.xxhash64("obj_id"), F.lit(step)) == 0).where(self.condition).count() * step, SCAN * n


@dataclass
class Text:
    """Terms in a posting table (obj_id, term); mode and / or."""

    postings: DataFrame
    terms: list[str]
    mode: str = "and"

    def ids(self) -> DataFrame:
        hit = self.postings.where(F.col("term").isin(self.terms)).groupBy("obj_id").agg(F.count_distinct("term").alias("n"))
        return hit.where(F.col("n") >= (len(set(self.terms)) if self.mode == "and" else 1)).select("obj_id")

    def estimate(self, sample: int | None = SAMPLE) -> tuple[int, float]:
        sizes = [r[1] for r in self.postings.where(F.col("term").isin(self.terms)).groupBy("term").count().collect()]
        rows = (min(sizes) if len(sizes) == len(set(self.terms)) else 0) if self.mode == "and" else sum(sizes)
        return rows, POST * sum(sizes)


@dataclass
class Similar:
    """Vectors nearer than ``threshold`` to one query vector, or its ``k`` nearest.

    With an ``index`` (a code tree over ``vectors``) the tree is searched and its candidates are
    verified; ``within`` (obj_id) then filters inside the traversal.
    """

    vectors: DataFrame
    query: list[float]
    threshold: float | None = None
    k: int | None = None
    within: DataFrame | None = None
    index: object = None

    def ids(self) -> DataFrame:
        return self.found().select("obj_id")

    def found(self) -> DataFrame:
        if self.index is not None:
            from hdvec.operators import codetree

            q = self.vectors.sparkSession.createDataFrame([(0, [float(x) for x in self.query])], "query_id long, vec array<double>")
            if self.k:
                return codetree.knn(self.index, q, self.k, base=self.vectors, allowed=self.within)
            return codetree.within(self.index, q, self.threshold, base=self.vectors, allowed=self.within)
        base = self.vectors if self.within is None else self.vectors.join(self.within, "obj_id", "left_semi")
        q = base.sparkSession.createDataFrame([(0, [float(x) for x in self.query])], "query_id long, vec array<double>")
        return search.knn_search(base, q, self.k) if self.k else search.range_search(base, q, self.threshold)

    def estimate(self, sample: int | None = SAMPLE) -> tuple[int, float]:
        """Selectivity from a sample of about ``sample`` vectors (None: all); cost of a full scan, or of an index's codes."""
        n = self.vectors.count()
        if self.k:
            return min(self.k, n), n * self._width() * MULTIPLY
        step = max(1, n // sample) if sample else 1
        hits = Similar(self.vectors.where(F.pmod(F.xxhash64("obj_id"), F.lit(step)) == 0), self.query, self.threshold).found().count()
        return hits * step, n * self._width() * MULTIPLY

    def _width(self) -> int:
        return len(self.query) if self.index is None else self.index.parts


@dataclass
class And:
    parts: list = field(default_factory=list)


@dataclass
class Or:
    parts: list = field(default_factory=list)


@dataclass
class Not:
    part: object
    universe: DataFrame


def normalise(p):
    """Flatten nested And/Or, push Not down to the leaves, and unite one conjunction's conditions on one table."""
    if isinstance(p, Not):
        if isinstance(p.part, Not):
            return normalise(p.part.part)
        if isinstance(p.part, (And, Or)):
            kind = Or if isinstance(p.part, And) else And
            return normalise(kind([Not(x, p.universe) for x in p.part.parts]))
        return Not(normalise(p.part), p.universe)
    if not isinstance(p, (And, Or)):
        return p
    flat, kind = [], type(p)
    for x in map(normalise, p.parts):
        flat += x.parts if isinstance(x, kind) else [x]
    if kind is And:
        merged: list = []
        for x in flat:
            same = next((m for m in merged if isinstance(x, Relational) and isinstance(m, Relational) and m.table is x.table), None)
            if same:
                merged[merged.index(same)] = Relational(same.table, f"({same.condition}) AND ({x.condition})")
            else:
                merged.append(x)
        flat = merged
    return kind(flat) if len(flat) > 1 else flat[0]


def _keep(ids: DataFrame, p) -> DataFrame:
    """The ids that also satisfy ``p``; a negation holds inside its universe only."""
    if isinstance(p, Not):
        return ids.join(p.universe.select("obj_id"), "obj_id", "left_semi").join(execute(p.part), "obj_id", "left_anti")
    return ids.join(execute(p), "obj_id", "left_semi")


def execute(p) -> DataFrame:
    """Object ids, every leaf on its own (the independent plan)."""
    if isinstance(p, And):
        out = execute(p.parts[0])
        for x in p.parts[1:]:
            out = _keep(out, x)
        return out
    if isinstance(p, Or):
        out = execute(p.parts[0])
        for x in p.parts[1:]:
            out = out.unionByName(execute(x))
        return out.distinct()
    if isinstance(p, Not):
        return p.universe.select("obj_id").join(execute(p.part), "obj_id", "left_anti")
    return p.ids()


def filter_first(filters: list, sim: Similar, mode: str = "within") -> DataFrame:
    """Cheap filters give the candidates, the search sees only those."""
    ids = execute(And(filters) if len(filters) > 1 else filters[0])
    if sim.k and mode == "intersect":
        return sim.ids().join(ids, "obj_id", "left_semi")
    return Similar(sim.vectors, sim.query, sim.threshold, sim.k, within=ids, index=sim.index).ids()


def search_first(filters: list, sim: Similar) -> DataFrame:
    """The search sees all, its hits are filtered (k-NN: the intersecting meaning)."""
    out = sim.ids()
    for x in filters:
        out = _keep(out, x)
    return out


def estimate(p, n: int, sample: int | None = SAMPLE) -> tuple[float, float]:
    """(rows, cost) of any predicate over ``n`` objects, its parts taken as independent."""
    if isinstance(p, Not):
        rows, cost = estimate(p.part, n, sample)
        return max(0.0, n - rows), cost
    if isinstance(p, (And, Or)):
        parts, share = [estimate(x, n, sample) for x in p.parts], 1.0
        for rows, _ in parts:
            s = min(1.0, rows / n)
            share *= s if isinstance(p, And) else 1 - s
        return n * (share if isinstance(p, And) else 1 - share), sum(c for _, c in parts)
    return p.estimate() if sample == SAMPLE else p.estimate(sample)


def optimise(p, mode: str = "intersect", sample: int | None = SAMPLE) -> dict:
    """Costs of the plans that give the same answer, and the cheapest.

    A conjunction with a similarity leaf can run its filters first (any predicates, by cost /
    (1 - selectivity)), the search first, or all parts on their own; ties go to filtering first.
    A k-NN among the qualifying objects (mode within) has only the filter-first plan. Other
    predicates have the independent plan.
    """
    parts = p.parts if isinstance(p, And) else [p]
    sim = next((x for x in parts if isinstance(x, Similar)), None)
    filters = [x for x in parts if x is not sim]
    if sim is None or not filters:
        n = max(1, _objects(p))
        rows, cost = estimate(p, n, sample)
        return {"filters": [], "similar": sim, "costs": {"independent": cost}, "choice": "independent", "rows": {"filters": [], "similar": rows}}
    n = max(1, sim.vectors.count())
    est = sorted(((x, *estimate(x, n, sample)) for x in filters), key=lambda e: e[2] / max(1e-9, 1 - min(1.0, e[1] / n)))
    sim_rows, sim_cost = estimate(sim, n, sample)
    share, spent = 1.0, 0.0
    for _, rows, cost in est:
        spent += cost * share
        share *= min(1.0, rows / n)
    costs = {"filter_first": spent + sim_cost * share}
    if mode == "intersect" or not sim.k:
        costs["search_first"] = sim_cost + sum(c for _, _, c in est) * min(1.0, sim_rows / n)
        costs["independent"] = sim_cost + sum(c for _, _, c in est)
        if sim.k:
            costs["filter_first"] = costs["independent"]
    return {"filters": [e[0] for e in est], "similar": sim, "costs": costs, "choice": min(costs, key=lambda c: (costs[c], c != "filter_first")), "rows": {"filters": [e[1] for e in est], "similar": sim_rows}}


def _objects(p) -> int:
    """Rows of the largest store that a predicate asks."""
    if isinstance(p, (And, Or)):
        return max(map(_objects, p.parts))
    if isinstance(p, Not):
        return p.universe.count()
    return p.table.count() if isinstance(p, Relational) else p.vectors.count() if isinstance(p, Similar) else p.postings.count()


def run(p, mode: str = "intersect") -> DataFrame:
    p = normalise(p)
    plan = optimise(p, mode)
    if plan["choice"] == "filter_first":
        return filter_first(plan["filters"], plan["similar"], mode)
    return search_first(plan["filters"], plan["similar"]) if plan["choice"] == "search_first" else execute(p)


def costs(p, mode: str = "intersect", sample: int | None = SAMPLE) -> list[tuple[str, float, int]]:
    """(sub-query, estimated rows, actual rows) of a conjunction's parts in the chosen order."""
    plan = optimise(normalise(p), mode, sample)
    parts = [*zip(plan["filters"], plan["rows"]["filters"]), (plan["similar"] or p, plan["rows"]["similar"])]
    return [(type(x).__name__, float(rows), execute(x).count()) for x, rows in parts]


def decompose(p, catalog, spark) -> object:
    """A predicate on attributes as one on stores. Leaves: (attribute, operator, value).

    The catalog names each attribute's store. Operators: SQL comparisons and ``like`` / ``in`` (relational),
    ``words`` / ``any`` (text: all or any of the words), ``near`` (vector: (query vector, threshold))
    and ``nearest`` ((query vector, k)). A store's table carries obj_id.
    """
    if isinstance(p, (And, Or)):
        return type(p)([decompose(x, catalog, spark) for x in p.parts])
    tables = {}

    def table(store):
        return tables.setdefault(store.path, store.read(spark))

    if isinstance(p, Not):
        part = decompose(p.part, catalog, spark)
        return Not(part, p.universe)
    attribute, operator, value = p
    store = catalog.resolve(attribute)
    if operator in ("near", "nearest"):
        rows = table(store).select("obj_id", F.col(attribute).alias("vec"))
        return Similar(rows, list(value[0]), **({"threshold": value[1]} if operator == "near" else {"k": value[1]}))
    if operator in ("words", "any"):
        from hdvec.sources.textstore import positional_postings

        return Text(positional_postings(table(store), "obj_id", attribute), list(value), "and" if operator == "words" else "or")
    quoted = lambda x: "'" + x.replace("\\", "\\\\").replace("'", "\\'") + "'" if isinstance(x, str) else str(x)
    text = "(" + ", ".join(map(quoted, value)) + ")" if operator == "in" else quoted(value)
    return Relational(table(store), f"`{attribute}` {operator} {text}")


def explain(plan: dict) -> str:
    names = [type(x).__name__ for x in plan["filters"]]
    return f"{plan['choice']}: filters {', '.join(names)} (rows {plan['rows']['filters']}), similar rows {plan['rows']['similar']}; " + ", ".join(f"{k} {v:.0f}" for k, v in plan["costs"].items())


def fetch(ids: DataFrame, tables: list[DataFrame]) -> DataFrame:
    """Attributes of the final ids, from each store by id."""
    out = ids
    for t in tables:
        out = out.join(t, "obj_id")
    return out
