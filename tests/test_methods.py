"""Worked examples, invariants and edge cases of the methods."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from hdvec import workloads
from hdvec.operators import baselines, codetree, hierarchy, pq, search, setjoin, sparse, upkeep
from hdvec.operators.components import connected_components
from hdvec.plans import multimodal as mm
from hdvec.sources.stores import Catalog, Store, ingest_vectors
from hdvec.sources.textstore import TextStore, positional_postings
from hdvec.workloads import planted, split, vectors
from tests import oracle


def test_two_codes_that_differ_in_one_part():
    rng = np.random.default_rng(0)
    table = rng.integers(0, 1 << 30, (8, 66))
    a = np.array([8, 6, 10, 23, 1, 39, 28, 65])
    b = a.copy()
    b[3] = 56
    assert pq.adc_delta(int(pq.adc(table, a[None])[0]), table, a, b) == pq.adc(table, b[None])[0]


def test_table_corners():
    table = np.array([[0.45, 0.88], [1.24, 0.82]])
    sums = [table[0, i] + table[1, j] for i in (0, 1) for j in (0, 1)]
    codes = np.array([[0, 0], [0, 1], [1, 0], [1, 1]])
    assert np.allclose(pq.adc(table, codes), sums)


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 10_000), st.integers(2, 60), st.integers(2, 6))
def test_bucket_tree_weighs_as_much_as_prim(seed, n, k):
    codes = np.unique(np.random.default_rng(seed).integers(0, k, (n, 8)), axis=0)
    a, b = pq.tree_edges(codes), pq.tree_edges(codes, "prim")
    assert len(a) == len(b) == len(codes) - 1
    assert sum(e[2] for e in a) == sum(e[2] for e in b)
    assert all((codes[x] != codes[y]).sum() == w for x, y, w in a)


def test_radius_covers_every_descendant():
    rng = np.random.default_rng(1)
    book = rng.normal(size=(8, 4, 2))
    codes = np.unique(rng.integers(0, 4, (200, 8)), axis=0)
    t = codetree.layout(codes, np.zeros(len(codes)), book, "buckets", 8, 16)
    v = book[np.arange(8), codes[t["order"]]].reshape(len(codes), -1)
    for i in range(len(v)):
        below = v[i : t["last"][i] + 1]
        assert np.sqrt(((below - v[i]) ** 2).sum(1)).max() <= t["radius"][i] + 1e-9
    sizes = np.unique(t["subtree"][t["subtree"] >= 0], return_counts=True)[1]
    assert sizes.max() <= 16


def test_sharing_and_pruning_save_work_on_clusters(spark, sf):
    v = planted(spark, sf, 0.4)
    q = v.where("obj_id % 100 = 0").withColumnRenamed("obj_id", "query_id")
    tree = codetree.build(v, pq.train_codebook(v, 8, 16), max_subtree=32)
    total = {}
    for key in ((False, False), (True, False), (False, True), (True, True)):
        total[key] = codetree.counters(tree, q, k=10, share=key[0], prune=key[1]).agg({"lookups": "sum", "visited": "sum"}).first().asDict()
    plain = total[False, False]
    assert total[True, False]["sum(lookups)"] < plain["sum(lookups)"]
    assert total[True, False]["sum(visited)"] == plain["sum(visited)"]
    assert total[False, True]["sum(visited)"] < 0.5 * plain["sum(visited)"]
    assert total[True, True]["sum(lookups)"] < total[True, False]["sum(lookups)"]


def test_filter_tree_contacts_fewer_machines(spark, sf):
    v = planted(spark, sf, 0.16)
    q = v.where("obj_id % 100 = 0").withColumnRenamed("obj_id", "query_id")
    tree = codetree.build(v, pq.train_codebook(v, 8, 16), max_subtree=16, max_diff=8)
    a = codetree.knn(tree, q, 5, scheme="filter_tree").collect()
    b = codetree.knn(tree, q, 5).collect()
    assert sorted(map(tuple, a)) == sorted(map(tuple, b))
    loads = [r[1] for r in codetree.place_subtrees(tree).groupBy("machine").sum("n").collect()]
    assert len(loads) == 8 and max(loads) <= 1.5 * min(loads) + 16 and sum(loads) == tree.nodes().where("subtree >= 0").count()
    v = planted(spark, sf, 0.4)
    tree = codetree.build(v, pq.train_codebook(v, 8, 16), max_subtree=8, max_diff=8)
    contacted = codetree.machines_contacted(tree, q, 5).collect()
    assert len(contacted) == q.count() and min(r["subtrees"] for r in contacted) < codetree.place_subtrees(tree).count()


def test_index_search_moves_no_nodes(spark, sf):
    v = vectors(spark, sf)
    tree = codetree.build(v, pq.first_codebook(v, 8, 16), cells=4)
    q = v.where("obj_id % 100 = 0").withColumnRenamed("obj_id", "query_id")
    found = codetree.scan(tree, q, k=3)
    assert "Exchange" not in found._jdf.queryExecution().executedPlan().toString()
    few = sorted(map(tuple, codetree.knn(tree, q, 7).collect()))
    assert few == sorted(map(tuple, codetree.knn(tree, q, 7, query_bytes=0).collect()))
    assert few == sorted(map(tuple, codetree.knn(tree, q, 7, query_bytes=0, max_shared=0).collect()))
    assert few == sorted(map(tuple, codetree.knn(tree, q, 7, order="level").collect()))
    exact = sorted((r[0], r[1]) for r in codetree.knn(tree, q, 7, base=v).collect())
    assert exact == sorted((r[0], r[1]) for r in codetree.knn(tree, q, 7, base=v, query_bytes=0).collect()) == sorted((r[0], r[1]) for r in search.knn_search(v, q, 7).collect())
    near = sorted((r[0], r[1]) for r in codetree.within(tree, q, 1.25, base=v).collect())
    assert near == sorted((r[0], r[1]) for r in codetree.within(tree, q, 1.25, base=v, query_bytes=0).collect()) == sorted((r[0], r[1]) for r in search.range_search(v, q, 1.25).collect())


@pytest.mark.parametrize("share", [0.02, 0.3, 0.0])
def test_filter_inside_the_traversal(spark, sf, share):
    v = vectors(spark, sf)
    allowed = v.where(f"pmod(xxhash64(obj_id), 100) < {100 * share}").select("obj_id")
    q = v.where("obj_id % 100 = 0").withColumnRenamed("obj_id", "query_id")
    tree = codetree.build(v, pq.first_codebook(v, 8, 16), cells=3)
    want = sorted((r[0], r[1]) for r in search.knn_search(v.join(allowed, "obj_id", "left_semi"), q, 4).collect())
    for how in ({}, {"max_shared": 0}):
        assert sorted((r[0], r[1]) for r in codetree.knn(tree, q, 4, base=v, allowed=allowed, **how).collect()) == want


def test_near_codes_share_a_cell(spark, sf):
    v = planted(spark, sf, 0.4)
    book = pq.train_codebook(v, 8, 16)
    weight = [codetree.build(v, book, cells=c, max_diff=8).nodes().selectExpr("sum(if(parent >= 0, w, 0))", "count_if(parent < 0)").first() for c in (1, 8)]
    assert weight[1][0] <= 1.05 * weight[0][0] and [w[1] for w in weight] == [1, 8]
    assert codetree.build(v, book, max_cell=100).nodes().groupBy("cell").count().agg({"count": "max"}).first()[0] <= 130


def test_tree_plans_prune_folders(spark, sf):
    base, q = split(spark, sf)
    tree = codetree.build(base, pq.first_codebook(base, 8, 4), max_subtree=16)
    plan = codetree.scan(tree, q, k=3, scheme="filter_tree")._jdf.queryExecution().toString()
    assert "PartitionFilters" in plan and "CartesianProduct" not in plan


def test_small_inputs(spark):
    empty = spark.createDataFrame([], "obj_id long, vec array<double>")
    one = spark.createDataFrame([(1, [1.0, 0.0])], "obj_id long, vec array<double>")
    q = one.withColumnRenamed("obj_id", "query_id")
    assert search.knn_search(empty, q, 3).count() == 0
    assert search.knn_search(one, q, 3).count() == 1
    assert search.knn_search(one, q, 0).count() == 0
    assert search.similarity_join(empty, None, 1.0).count() == 0
    assert [tuple(r) for r in search.similarity_groupby(one, 1.0).collect()] == [(1, 1)]


def test_strict_and_inclusive_ranges(spark):
    rows = spark.createDataFrame([(1, [0.0, 0.0]), (2, [3.0, 4.0])], "obj_id long, vec array<double>")
    q = rows.where("obj_id = 1").withColumnRenamed("obj_id", "query_id")
    assert search.range_search(rows, q, 5.0).count() == 1
    assert search.range_search(rows, q, 5.0, inclusive=True).count() == 2


def test_bad_vectors_are_rejected(spark):
    rows = [(1, [1.0, 2.0]), (2, None), (3, [1.0]), (4, [float("nan"), 0.0]), (5, [float("inf"), 0.0]), (6, [0.0, 0.0]), (None, [1.0, 1.0]), (1, [1.0, 2.0])]
    good, bad = ingest_vectors(spark.createDataFrame(rows, "id long, v array<double>"), "id", "v", 2, unit=True)
    assert [r[0] for r in good.collect()] == [1]
    assert {r[0]: r[1] for r in bad.collect()} == {2: "null vector", 3: "wrong length", 4: "not finite", 5: "not finite", 6: "zero vector", None: "null id"}


def test_components_of_long_chain_and_hub(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 160)] + [(7, 7), (200, None)]
    got = {r[0]: r[1] for r in connected_components(spark.createDataFrame(edges, "src long, dst long")).collect()}
    assert got == {**{i: 0 for i in range(41)}, **{i: 100 for i in range(100, 160)}}


def test_prefix_filter_loses_nothing(spark):
    rng = np.random.default_rng(3)
    sets = [(i, [f"t{j}" for j in rng.choice(12, rng.integers(0, 7), replace=False)]) for i in range(60)]
    rows = sparse.set_rows(spark.createDataFrame(sets, "obj_id long, terms array<string>"))
    for num, den, incl in ((1, 2, True), (1, 2, False), (2, 3, True), (1, 3, False)):
        want = set()
        for i, a in sets:
            for j, b in sets:
                o, u = len({*a} & {*b}), len({*a} | {*b})
                if i < j and o and (o * den >= u * num if incl else o * den > u * num):
                    want.add((i, j))
        for positional in (True, False):
            got = {(r[0], r[1]) for r in sparse.jaccard_join(rows, None, num, den, incl, positional).collect()}
            assert got == want


def test_only_the_stretched_cluster_splits(spark):
    rng = np.random.default_rng(5)
    members, centre = [], [(0, 0), (10, 0), (0, 10), (10, 10)]
    for c, (x, y) in enumerate(centre):
        members += [(c, 100 * c + i, [x + rng.normal() * 0.3, y + rng.normal() * 0.3]) for i in range(30)]
    batch = [(1000 + i, [10 + 3.0 + rng.normal() * 0.3, 0.0]) for i in range(20)] + [(2000 + i, [0.0, 10 + rng.normal() * 0.3]) for i in range(5)]
    m, touched = hierarchy.maintain(spark.createDataFrame(members, "cluster_id long, obj_id long, vec array<double>"), spark.createDataFrame(batch, "obj_id long, vec array<double>"), 5, 1.0, 20)
    sizes = {r[0]: r[1] for r in m.groupBy("cluster_id").count().collect()}
    assert sizes == {0: 30, 2: 35, 3: 30, 4: 30, 5: 20} or sizes == {0: 30, 2: 35, 3: 30, 4: 20, 5: 30}
    assert 0 not in touched and 3 not in touched


def test_upkeep_names_all_changed_clusters_and_settles(spark):
    rng = np.random.default_rng(5)
    point = lambda x, y: [x + rng.normal() * 0.3, y + rng.normal() * 0.3]
    members = [(c, 1000 * c + i, point(*p)) for c, p in enumerate([(0, 0), (10, 0), (0, 10), (10, 10)]) for i in range(30)]
    # cluster 1 stretches into 16 groups, which takes four rounds of halving; cluster 2 only grows
    batch = [(10_000 + i, point(14 + 4 * (i % 16), 0)) for i in range(480)] + [(20_000 + i, point(0, 10)) for i in range(5)]
    m, touched = hierarchy.maintain(spark.createDataFrame(members, "cluster_id long, obj_id long, vec array<double>"), spark.createDataFrame(batch, "obj_id long, vec array<double>"), 5, 1.0, 20)
    rows = m.collect()
    old, now = {o: c for c, o, _ in members}, {}
    for r in rows:
        now.setdefault(r["cluster_id"], []).append((r["obj_id"], r["vec"]))
    assert len(rows) == len(members) + len(batch)
    assert touched == {c for c, x in now.items() if any(old.get(o) != c for o, _ in x) or {o for o, k in old.items() if k == c} - {o for o, _ in x}}
    assert 2 in touched and len(touched) > 8
    for c, x in now.items():
        v = np.array([y for _, y in x])
        assert len(x) >= 5 and not (c in touched and len(x) > 20 and ((v - v.mean(0)) ** 2).sum(1).mean() > 1.0)


def test_upkeep_rebuilds_changed_leaves_only(spark, sf):
    v = planted(spark, sf, 0.16)
    index = upkeep.build(v.where("obj_id % 25 < 15"), max_leaf=40)
    some = v.where("obj_id % 25 >= 15 and obj_id < 50")
    after = index.update(some, v.where("obj_id = 500").select("obj_id"), 5, 0.1, 40)
    kept = {i for i, x in after.owner.items() if x == 0}
    assert len(kept) > len(after.owner) / 2 and after.report["encoded"] < 0.5 * after.report["total"]
    assert sorted(r[0] for r in after.members().select("obj_id").collect()) == sorted(set(r[0] for r in v.where("obj_id % 25 < 15").unionByName(some).select("obj_id").collect()) - {500})
    # the changed leaves' rows are those of a fresh build of the same members
    rows = lambda t: sorted((r["cell"], r["pre"], r["last"], tuple(r["code"]), round(r["radius"], 9), tuple(r["members"])) for r in t.nodes().collect())
    fresh = codetree.build(after.members().withColumnRenamed("cluster_id", "cell"), after.book)
    assert rows(after.tree()) == rows(fresh)
    back = upkeep.load(spark, index.folder, 8)
    assert back.version == 1 and back.owner == after.owner and rows(back.tree()) == rows(fresh) and rows(upkeep.load(spark, index.folder, 8, 0).tree()) == rows(index.tree())
    assert np.allclose(back.book, index.book)


def test_emptied_leaves_go_and_lone_children_move_up(spark):
    rng = np.random.default_rng(2)
    rows = [(100 * c + i, [10.0 * c + rng.normal() * 0.1, 0.0]) for c in range(4) for i in range(20)]
    v = spark.createDataFrame(rows, "obj_id long, vec array<double>")
    index = upkeep.build(v, branch=2, max_leaf=25, parts=2, centroids=4)
    assert len(index.leaves()) == 4
    left = index.update(None, v.where("obj_id < 100"), 0, 1e9, 10**9)
    assert len(left.leaves()) == 3 and all(n["parent_id"] == -1 or n["parent_id"] in left.nodes for n in left.nodes.values())
    assert all(sum(x["parent_id"] == i for x in left.nodes.values()) >= 2 for i, n in left.nodes.items() if not n["is_leaf"])
    small = left.update(None, v.where("obj_id < 300 and obj_id % 100 > 2"), 5, 1e9, 10**9)
    assert small.report["merged"] >= 1 and small.members().count() == 26
    empty = small.update(None, v, 5, 1.0, 10)
    assert empty.members().count() == 0 and len(empty.leaves()) == 1
    again = empty.update(v, None, 5, 1.0, 15)
    assert again.members().count() == 80 and len(again.leaves()) == 4
    assert again.update(v.limit(0), None, 5, 1.0, 15).report["touched"] == 0


def test_hierarchy_leaves_hold_everything(spark, sf):
    v = vectors(spark, sf)
    nodes, members = hierarchy.build_hierarchy(v, branch=3, max_leaf=80)
    leaves = {n["cluster_id"] for n in nodes if n["is_leaf"]}
    assert members.count() == v.count() and {r[0] for r in members.select("cluster_id").distinct().collect()} <= leaves
    x = np.array(v.first()["vec"], float)
    assert hierarchy.descend(x, nodes) in leaves


def test_order_of_subqueries_follows_selectivity(spark, sf):
    v = vectors(spark, sf)
    q = v.where("obj_id = 0").first()["vec"]
    table = v.select("obj_id")
    few = mm.optimise(mm.And([mm.Relational(table, "obj_id < 5"), mm.Similar(v, q, 1.3)]))
    assert few["choice"] == "filter_first" and "filter_first" in mm.explain(few)
    big = mm.Relational(table, "obj_id >= 0")
    big.estimate = lambda: (500, 1e6)
    assert mm.optimise(mm.And([big, mm.Similar(v, q, 1.0)]))["choice"] == "search_first"


def test_cost_estimates_of_whole_tables(spark, sf, monkeypatch):
    """Estimates of a sample differ from the SQL on tables larger than it."""
    monkeypatch.setattr(mm, "SAMPLE", 7)
    oracle.check(spark, sf, "mm_cost", workloads.queries()["mm_cost"], workloads.oracles()["mm_cost"])


def test_catalog_round_trip(spark, tmp_path):
    c = Catalog()
    c.add("goods", Store("relational", "/x"), ["name", "price"])
    with pytest.raises(ValueError):
        c.add("other", Store("text", "/y"), ["price"])
    c.save(spark, f"file://{tmp_path}/catalog")
    assert Catalog.load(spark, f"file://{tmp_path}/catalog").resolve("price").kind == "relational"


def test_exact_methods_have_full_recall(spark, sf):
    from hdvec.workloads_more import recall_by_method

    got = {r[0]: r[1] for r in recall_by_method(spark, sf).collect()}
    assert got["tree_exact"] == 1.0
    assert got["adc_refined"] >= got["adc"] and got["graph"] >= 0.5


@pytest.mark.parametrize("threshold", [0.2, 0.5, 0.8])
def test_cosine_join_against_brute_force(spark, threshold):
    rng = np.random.default_rng(11)
    x = (rng.random((60, 30)) < 0.25) * rng.random((60, 30)) ** 3
    x[40:] = x[:20] + 0.05 * (rng.random((20, 30)) < 0.1)
    x[:, 0] = 0.3
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    rows = spark.createDataFrame([(i, f"t{j:02d}", float(x[i, j])) for i in range(60) for j in range(30) if x[i, j] > 0], "obj_id long, term string, w double")
    want = {(i, j) for i in range(60) for j in range(i + 1, 60) if x[i] @ x[j] > threshold}
    assert want and {(r[0], r[1]) for r in sparse.cosine_join(rows, threshold).collect()} == want
    for share in (0.3, 1.0):
        assert want <= {(r[0], r[1]) for r in sparse.cosine_candidates(rows, threshold, share).collect()}


def test_text_store(spark, tmp_path):
    texts = [(1, "red shoes, red laces"), (2, "Laces red"), (3, None), (4, ""), (5, "the red red laces"), (6, "blue")]
    store = TextStore.write(positional_postings(spark.createDataFrame(texts, "doc_id long, text string")), str(tmp_path / "text"))

    def ids(terms, mode):
        return sorted(r[0] for r in store.search(terms, mode).collect())

    assert ids(["red", "laces"], "and") == [1, 2, 5] and ids(["shoes", "blue"], "or") == [1, 6]
    assert ids(["red", "laces"], "phrase") == [1, 5] and ids(["red", "red"], "phrase") == [5] and ids(["laces", "red", "laces"], "phrase") == []
    assert ids(["green"], "or") == [] and ids(["red", "green"], "and") == []
    best = store.bm25(["red", "shoes"], 2).collect()
    assert [r["obj_id"] for r in best] == [1, 5] and [r["rank"] for r in best] == [1, 2]


def test_jdbc_store(spark, tmp_path):
    url = f"jdbc:derby:{tmp_path}/db;create=true"
    spark.range(20).selectExpr("id AS obj_id", "CAST(id * 10 AS DOUBLE) AS price").write.format("jdbc").option("url", url).option("dbtable", "items").save()
    found = Store("relational", url, "jdbc", {"dbtable": "items"}).read(spark).where("price < 40").select("obj_id")
    assert "LessThan(PRICE,40.0)".lower() in found._jdf.queryExecution().toString().lower()
    assert sorted(r[0] for r in found.collect()) == [0, 1, 2, 3]


def test_late_rows_are_kept_apart(spark, tmp_path):
    from hdvec.streaming import updates

    for hours in ([10, 12], [11, 9, None], [12]):
        rows = [(h, None if h is None else f"2024-01-01 {h:02d}:30:00") for h in hours]
        spark.createDataFrame(rows, "h int, t string").selectExpr("h", "CAST(t AS TIMESTAMP) AS ts").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("h int, ts timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    on_time, late = updates.split_late(stream, str(tmp_path / "out"), "ts", "1 hour")
    assert sorted(r["h"] for r in on_time.collect()) == [10, 11, 12, 12]
    assert {r["h"] for r in late.collect()} == {9, None}


@pytest.mark.parametrize("k", [1, 5, 100])
def test_early_stop_finds_the_same(spark, k):
    rng = np.random.default_rng(k)
    rows = []
    for i in range(120):
        terms = np.unique(np.minimum(rng.zipf(1.4, 12), 60))
        w = rng.random(len(terms)) / np.log(2 + 60 / terms)
        rows += [(i, int(t), float(x)) for t, x in zip(terms, w / np.sqrt((w * w).sum()))]
    rows += [(200, 999, 1.0)]  # shares no term: as a query it has no answer
    df = spark.createDataFrame(rows, "obj_id long, term int, w double").cache()
    queries = df.where("obj_id % 20 = 0")

    def found(d):
        return sorted((r["query_id"], r["rank"], r["obj_id"], round(r["sim"], 9)) for r in d.collect())

    want = found(sparse.cosine_search(df, queries, k))
    for share in (0.3, 0.5, 1.1):
        assert found(sparse.cosine_search_early(df, queries, k, share)) == want
    assert found(sparse.cosine_search_early(df.limit(0), queries, k)) == []


def test_tfidf_vectors_are_the_weights_by_document(spark, monkeypatch):
    """In blocks of four words; rows of one id are one document, null texts and ids have no vector."""
    monkeypatch.setattr(sparse, "BLOCK_WORDS", 4)
    texts = [(1, "a b a c"), (2, "a b"), (3, None), (4, "a"), (5, "c c d e f g h"), (5, "a d"), (None, "z a"), (6, "")]
    docs = spark.createDataFrame(texts, "doc_id long, text string").repartition(3)
    want = {(r["obj_id"], r["term"]): r["w"] for r in sparse.tfidf(docs).collect()}
    got = {(r["obj_id"], r["term"]): r["w"] for r in sparse.vector_rows(sparse.tfidf_vectors(docs)).collect()}
    assert got == pytest.approx(want) and (5, "d") in got


def test_nearest_vectors_leave_the_task_as_its_k_best(spark):
    """2000 objects that share a term with each of 20 queries: every pair was exchanged before, 39,980 rows."""
    docs = spark.range(2000).selectExpr("id AS doc_id", "concat('all x', id % 7, ' y', id % 50, ' z', id) AS text").repartition(4)
    vectors = sparse.tfidf_vectors(docs.unionByName(spark.createDataFrame([(9999, "none")], "doc_id long, text string")))
    found = setjoin.nearest(vectors, vectors.where("obj_id % 100 = 0"), 3)
    assert found.count() <= 20 * 3 * vectors.rdd.getNumPartitions()
    best = sparse.nearest_vectors(vectors, vectors.where("obj_id % 100 = 0"), 3)
    rows = sparse.vector_rows(vectors).toPandas()
    full = rows.merge(rows[rows.obj_id % 100 == 0], on="term", suffixes=("", "_q")).query("obj_id != obj_id_q")
    full = full.assign(sim=full.w * full.w_q).groupby(["obj_id_q", "obj_id"], as_index=False).sim.sum()
    full = full.assign(sim=full.sim.round(9)).sort_values(["obj_id_q", "sim", "obj_id"], ascending=[True, False, True]).groupby("obj_id_q").head(3)
    assert sorted((r.query_id, r.obj_id) for r in best.collect()) == sorted(zip(full.obj_id_q, full.obj_id))


def test_early_stop_finishes_few_objects(monkeypatch):
    """Remaining terms were added for every object over the first pass's floor, whatever was met since."""
    import pyarrow as pa
    from types import SimpleNamespace

    from hdvec.operators import setjoin

    rng, words = np.random.default_rng(3), [f"w{i}" for i in range(40)]
    w = rng.random((4000, 40)) * (rng.random((4000, 40)) < np.linspace(0.02, 0.9, 40))
    w[:, 39] += 0.01

    def table(ids, w, **more):
        sets = [np.flatnonzero(r) for r in w]
        return pa.table({"obj_id": pa.array(ids), "terms": [[words[j] for j in r] for r in sets], "weights": [v[r].tolist() for v, r in zip(w, sets)], **more})

    soon, late = np.where(np.arange(40) < 36, w[:50], 0), w[:50, 36:]
    skipped, ids, k = late @ w[:, 36:].max(0), np.arange(4000), 5
    asked = table(ids[:50], soon, total=np.zeros(50))
    size = (late > 0).sum(1)
    code = [i for r in late for i in np.flatnonzero(r)]
    block = setjoin._query_block(asked) | {"late_words": pa.array(words[36:]), "late_code": np.array(code), "late_w": late[late > 0], "late_size": size, "late_at": np.cumsum(size) - size, "floor": skipped, "skipped": skipped}
    block = getattr(setjoin, "_common", lambda x: x)(block)
    added, form = [], setjoin._late
    monkeypatch.setattr(setjoin, "SUMS", 5000, raising=False)
    monkeypatch.setattr(setjoin, "_late", lambda *a: added.append(len(a[-1])) or form(*a))
    batches = [b for lo in range(0, 4000, 250) for b in table(ids[lo : lo + 250], w[lo : lo + 250]).to_batches()]
    (found,) = setjoin._nearest(batches, SimpleNamespace(value=block), k)
    full = w[:50] @ w.T
    full[ids[:50], ids[:50]] = -1
    full[(soon > 0).astype(int) @ (w.T > 0).astype(int) == 0] = -1
    best = {(q, o) for q in range(50) for o in np.argsort(-full[q], kind="stable")[:k]}
    assert set(zip(found.column(0).to_pylist(), found.column(1).to_pylist())) == best
    assert np.allclose(found.column(2).to_numpy(), [full[q, o] for q, o in zip(found.column(0).to_pylist(), found.column(1).to_pylist())])
    assert sum(added) < 100_000


@pytest.mark.parametrize("num, den, inclusive", [(3, 10, False), (3, 10, True), (5, 10, True), (8, 10, True)])
def test_set_join_reads_postings_by_the_pair_of_sizes(monkeypatch, num, den, inclusive):
    """All postings of a prefix for the smallest partner were read, whatever the sizes of the pair."""
    import pyarrow as pa
    from types import SimpleNamespace

    from hdvec.operators import setjoin

    rng = np.random.default_rng(9)
    often = np.linspace(0.01, 0.7, 300) ** 2
    sets = [np.flatnonzero(rng.random(300) < often * rng.uniform(0.3, 1.6)) for _ in range(250)]
    for i in range(0, 250, 3):  # near copies, subsets and rows of one term
        sets[i] = np.union1d(sets[i + 1 - (i == 249)][:: 1 + i % 3], rng.choice(300, i % 40))
    sets = sorted([t if len(t) else np.array([i % 300]) for i, t in enumerate(sets)], key=len)
    ids = np.arange(250) * 7 % 250
    table = pa.table({"obj_id": pa.array(ids), "n": pa.array([len(t) for t in sets], pa.int32()), "ranks": pa.array([t.tolist() for t in sets], pa.list_(pa.int32())), "block": pa.array(np.repeat([0, 1], [120, 130]).astype(np.int32))})
    read, form = [], setjoin._chunk
    monkeypatch.setattr(setjoin, "_chunk", lambda *a: read.append(int(a[11].sum())) or form(*a))
    found = []
    for j in (0, 1):
        block = setjoin._index(table.filter(pa.array(table["block"].to_numpy() == j)), num, den, inclusive)
        asked = table.filter(pa.array(table["block"].to_numpy() <= j)).combine_chunks().to_batches()
        found += [r for b in setjoin._probe(asked, SimpleNamespace(value=block), j, num, den, inclusive) for r in zip(*(c.to_pylist() for c in b.columns))]
    has = np.zeros((250, 300), int)
    for i, t in enumerate(sets):
        has[ids[i], t] = 1
    both, n = has @ has.T, has.sum(1)
    union = n[:, None] + n - both
    near = both * den >= union * num if inclusive else both * den > union * num
    assert sorted(found) == [(l, r, both[l, r], union[l, r]) for l, r in np.argwhere(np.triu(near, 1)).tolist()] and len(found) > 10
    if num == 3:
        assert sum(read) < 400_000


def test_scatter_contacts_every_machine_once(spark, sf, monkeypatch):
    """A table with more cells than machines still has eight contacts a query."""
    def small(spark, d, **how):
        return codetree.build(vectors(spark, d), workloads.book(spark, d), max_cell=5, **how)

    assert small(spark, sf, cells=8).cells > 8
    monkeypatch.setattr(workloads, "tree", small)
    oracle.check(spark, sf, "contacts_scatter", workloads.queries()["contacts_scatter"], workloads.oracles()["contacts_scatter"])


@pytest.mark.parametrize("how", [{"k": 10}, {"threshold": 1.0, "prune": False}])
def test_counters_do_not_depend_on_the_size_of_the_query_table(spark, sf, how):
    """Queries of over ``query_bytes`` reached only the cell of their nearest centre."""
    v = vectors(spark, sf)
    tree = codetree.build(v, pq.first_codebook(v, 8, 16), cells=8)
    q = v.where("obj_id % 20 = 0").withColumnRenamed("obj_id", "query_id")
    allowed = v.where("obj_id % 3 = 0").select("obj_id")
    asked = [codetree.counters(tree, q, machines=8, **how, **more) for more in ({}, {"query_bytes": 5000}, {"allowed": allowed}, {"allowed": allowed, "query_bytes": 5000}, {"allowed": allowed, "query_bytes": 5000, "max_shared": 8})]
    found = [sorted(map(tuple, c.select("query_id", "lookups", "visited", "contacts", "returned").collect())) for c in asked]
    assert found[0] == found[1] and found[2] == found[3] == found[4]
    assert len(found[0]) == q.count() and ("k" not in how or {r[3] for r in found[0]} == {8})


def test_scan_forms_no_block_of_all_queries(monkeypatch):
    """Tasks of a k-NN join with many queries held a distance for each query and row of a batch at once."""
    import pyarrow as pa
    from types import SimpleNamespace

    x = np.random.default_rng(5).normal(size=(3000, 4))
    ids, sizes, block = np.arange(3000), [], search.M.block
    monkeypatch.setattr(search.M, "block", lambda *a: sizes.append(len(a[1]) * len(a[2])) or block(*a))
    batch = pa.RecordBatch.from_arrays([pa.array(ids), pa.array(x.tolist(), pa.list_(pa.float64()))], ["obj_id", "vec"])
    d = np.sqrt(((x[:, None] - x) ** 2).sum(-1))
    np.fill_diagonal(d, np.inf)
    how = {"metric": "l2", "p": 2.0, "inclusive": False, "exclude_self": True}
    parts = list(search._scan([batch.slice(0, 1700), batch.slice(1700)], SimpleNamespace(value=(ids, x)), k=3, threshold=None, **how))
    got = sorted((q, v, o) for b in parts for q, o, v in zip(*(c.to_pylist() for c in b.columns)))
    assert [o for _, _, o in got] == np.argsort(d, axis=1, kind="stable")[:, :3].ravel().tolist()
    parts = list(search._scan([batch], SimpleNamespace(value=(ids, x)), k=None, threshold=0.3, **how))
    assert sorted((q, o) for b in parts for q, o in zip(b.column(0).to_pylist(), b.column(1).to_pylist())) == [tuple(r) for r in np.argwhere(d < 0.3).tolist()]
    assert max(sizes) <= 1 << 20


@pytest.mark.parametrize("num, den, inclusive", [(1, 2, True), (3, 10, False), (8, 10, True), (3, 50, True)])
def test_set_join_exchanges_no_candidates(spark, num, den, inclusive):
    """Candidate pairs with their sets went through exchanges that grew with the square of the table."""
    rng = np.random.default_rng(3)
    sets = {i: set((rng.zipf(1.3, rng.integers(1, 60)) % 400).tolist()) for i in range(150)}
    sets |= {1000 + i: sets[i % 40] - set(rng.choice(400, 8).tolist()) or {1} for i in range(60)} | {2000 + i: sets[7] for i in range(30)}
    rows = spark.createDataFrame([(i, str(t), len(s)) for i, s in sets.items() for t in s], "obj_id long, term string, n int")
    want = set()
    for a in sets:
        for b in sets:
            o, u = len(sets[a] & sets[b]), len(sets[a] | sets[b])
            if a < b and (o * den >= u * num if inclusive else o * den > u * num) and o:
                want.add((a, b, o, u))
    found = setjoin.self_join(rows, num, den, inclusive, block_terms=700)
    got = [tuple(r) for r in found.select("l_id", "r_id", "overlap", "union_size").collect()]
    assert len(got) == len(want) and set(got) == want
    plan = sparse.jaccard_join(rows, None, num, den, inclusive)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_set_search_counts_in_the_task(spark):
    """A row per query, object and common term went through an exchange, with the square of the table."""
    rng = np.random.default_rng(4)
    sets = {i: set(rng.integers(0, 60, rng.integers(1, 30)).tolist()) for i in range(300)}
    rows = spark.createDataFrame([(i, str(t), len(s)) for i, s in sets.items() for t in s], "obj_id long, term string, n int").repartition(3)
    queries = rows.where("obj_id % 10 = 0")
    sim = {(q, o): len(sets[q] & sets[o]) / len(sets[q] | sets[o]) for q in sets if q % 10 == 0 for o in sets if sets[q] & sets[o]}
    found = setjoin.search(rows, queries, None, 1, 10, False, block_terms=100)
    assert sorted(map(tuple, found.collect())) == sorted((q, o, s) for (q, o), s in sim.items() if s > 0.1)
    best = sparse.jaccard_search(rows, queries, k=4)
    want = {(q, o, s, i + 1) for q in sets if q % 10 == 0 for i, (s, o) in enumerate(sorted(((s, o) for (p, o), s in sim.items() if p == q), key=lambda x: (-x[0], x[1]))[:4])}
    assert set(map(tuple, best.collect())) == want
    assert "Exchange" not in sparse.jaccard_search(rows, queries, num=1, den=10)._jdf.queryExecution().executedPlan().toString()


def test_weighted_join_exchanges_no_candidates(spark):
    """Every common term of a candidate pair went through an exchange."""
    rng = np.random.default_rng(6)
    sets = {i: dict(zip(rng.choice(50, 12, replace=False).tolist(), rng.integers(1, 9, 12).tolist())) for i in range(120)}
    rows = spark.createDataFrame([(i, t, float(w)) for i, s in sets.items() for t, w in s.items()], "obj_id long, term long, w double").repartition(3)
    low = {(a, b): sum(min(w, sets[b].get(t, 0)) for t, w in sets[a].items()) for a in sets for b in sets if a < b}
    sim = {(a, b): v / (sum(sets[a].values()) + sum(sets[b].values()) - v) for (a, b), v in low.items()}
    found = setjoin.weighted_self_join(rows, 0.2, block_terms=300)
    assert sorted(map(tuple, found.collect())) == sorted((a, b, s) for (a, b), s in sim.items() if s > 0.2)
    assert "Exchange" not in sparse.weighted_jaccard_join(rows, 0.2)._jdf.queryExecution().executedPlan().toString()


def test_exact_tree_search_verifies_beside_the_cell(spark, monkeypatch):
    """No candidate is joined with the raw vectors after the search; rows that repeat an id are answers once each."""
    rng = np.random.default_rng(4)
    x = rng.normal(size=(300, 12)).round(3)
    x[200:240] = x[200]  # one code of many members
    ids = np.arange(300)
    ids[-1], x[-1] = 7, x[7]
    ids[-2] = 9  # an id with two vectors
    base = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x)], "obj_id long, vec array<double>")
    queries = spark.createDataFrame([(int(i), x[i].tolist()) for i in (0, 7, 9, 210)], "query_id long, vec array<double>")
    tree = codetree.build(base, pq.first_codebook(base, 4, 8), cells=3)
    far = {i: sorted((float(np.sqrt(((v - x[i]) ** 2).sum())), int(o)) for o, v in zip(ids, x)) for i in (0, 7, 9, 210)}
    want = sorted((i, o) for i, row in far.items() for _, o in row[:5])
    near = sorted((i, o) for i, row in far.items() for d, o in row if d < 3.0)
    for rows in (40_000, 15):
        monkeypatch.setattr(codetree, "CELL_ROWS", rows, raising=False)
        found, within = codetree.knn(tree, queries, 5, base=base), codetree.within(tree, queries, 3.0, base=base)
        assert sorted((r[0], r[1]) for r in found.select("query_id", "obj_id").collect()) == want
        assert sorted((r[0], r[1]) for r in within.select("query_id", "obj_id").collect()) == near
        assert not any("Join" in df._jdf.queryExecution().optimizedPlan().toString() for df in (found, within))


def test_many_queries_traverse_a_small_cell_at_once(spark):
    rng = np.random.default_rng(6)
    x = rng.normal(size=(200, 8))
    base = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "obj_id long, vec array<double>")
    tree = codetree.build(base, pq.first_codebook(base, 4, 8))
    wide = codetree.code_type(tree.book)
    s = codetree.Slice(tree.rows("whole").first().asDict(), 4, wide)
    raw, q = codetree.Raw(s, np.arange(200), x, tree.book, wide), x[::9] + 0.01
    tables, d = np.stack([pq.lookup_table(v, tree.book) for v in q]), np.sqrt(((x - q[:, None]) ** 2).sum(2))
    for k, limit, prune in ((5, np.inf, True), (5, 2.5, True), (None, 2.0, True), (None, 2.0, False)):
        bound = np.full(len(q), limit)
        at, obj, dist = raw.verify_many(s.scan_many(tables, k, bound, prune), q, k, bound)
        want = [set((np.argsort(row)[:k] if k else np.flatnonzero(row < limit)).tolist()) for row in d]
        want = [{o for o in w if row[o] <= limit} for w, row in zip(want, d)]
        assert [set(obj[at == i].tolist()) for i in range(len(q))] == want and np.allclose(dist, d[at, obj])


def test_cosine_join_exchanges_no_candidates(spark, monkeypatch):
    """Every candidate went through an exchange with all its terms; rows of one id are one document, null texts and ids are in no pair."""
    monkeypatch.setattr(sparse, "BLOCK_WORDS", 40)
    rng = np.random.default_rng(3)
    texts = [(i, " ".join(f"w{j}" for j in (30 * rng.random(8) ** 2).astype(int))) for i in range(120)]
    docs = spark.createDataFrame([*texts, (5, "w1 w2"), (None, "w1 w2 w3"), (200, None), (201, ""), *[(i, texts[7][1]) for i in range(210, 216)]], "doc_id long, text string").repartition(3)
    w = sparse.tfidf(docs).where("obj_id is not null").toPandas().pivot(index="obj_id", columns="term", values="w").fillna(0)
    sim = w.to_numpy() @ w.to_numpy().T
    want = {(int(w.index[i]), int(w.index[j])): sim[i, j] for i, j in zip(*np.nonzero(np.triu(sim > 0.5, 1)))}
    for found in (sparse.tfidf_cosine_join(docs, 0.5, block_terms=150), sparse.cosine_join(sparse.tfidf(docs), 0.5, block_terms=300)):
        assert {(r[0], r[1]): r[2] for r in found.collect()} == pytest.approx(want) and len(want) > 15
        assert "Exchange" not in found._jdf.queryExecution().executedPlan().toString()


def test_routed_range_search_verifies_beside_the_cell(spark, monkeypatch):
    """No candidate is joined with the raw vectors, though the queries are a table; cells in parts and queries in turns give the same."""
    rng = np.random.default_rng(8)
    x = rng.normal(size=(240, 12)).round(3)
    x[200:] = x[199]  # one code of many members
    base = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "obj_id long, vec array<double>")
    tree = codetree.build(base, pq.first_codebook(base, 4, 8), cells=3)
    far = np.sqrt(((x - x[:, None]) ** 2).sum(2))
    want = sorted((i, j) for i in range(240) for j in range(i + 1, 240) if far[i, j] < 3.0)
    for rows, asked, tile in ((40_000, 16_384, 1 << 20), (15, 50, 1000)):
        for name, value in (("CELL_ROWS", rows), ("QUERY_ROWS", asked), ("TILE", tile)):
            monkeypatch.setattr(codetree, name, value, raising=False)
        found = codetree.self_join(tree, base, 3.0, query_bytes=0)
        assert sorted((r[0], r[1]) for r in found.select("l_id", "r_id").collect()) == want
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" not in plan and "CoGroups" not in plan and "held" not in plan.split("MapInArrow")[0]
    assert codetree.self_join(tree, base.limit(0), 3.0, query_bytes=0).count() == 0


def test_lsh_verifies_in_the_task(spark):
    """With buckets that hold everything, every pair of query and row went through two exchanges, once a table before ``distinct``."""
    x = np.random.default_rng(2).normal(size=(500, 6))
    x[300:320] = x[3]
    base = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "obj_id long, vec array<double>").repartition(3)
    queries = base.where("obj_id % 50 = 3").withColumnRenamed("obj_id", "query_id")
    far = np.sqrt(((x - x[:, None]) ** 2).sum(2))
    found = baselines.lsh_search(base, queries, 5, tables=3, width=1000.0)
    every = {i: [int(j) for j in np.lexsort((np.arange(500), far[i]))[:5]] for i in range(3, 500, 50)}
    got = {i: [r["obj_id"] for r in found.where(f"query_id = {i}").orderBy("rank").collect()] for i in every}
    assert {i: len(v) for i, v in got.items()} == dict.fromkeys(every, 5)
    assert sum(len(set(got[i]) & set(every[i])) for i in every) >= 0.9 * 5 * len(every)  # a projection's sign may part a pair in all tables
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Generate" not in plan
    q, some = x[[3, 53]], spark.createDataFrame([(3, x[3].tolist()), (53, x[53].tolist())], "query_id long, vec array<double>")
    for degree, beam in ((4, 3), (8, 20)):
        walked = baselines.graph_search(base, some, 5, degree=degree, beam=beam).orderBy("query_id", "rank").collect()
        assert len(walked) == 10 and all(abs(r["dist"] - np.sqrt(((x[r["obj_id"]] - x[r["query_id"]]) ** 2).sum())) < 1e-9 for r in walked)
