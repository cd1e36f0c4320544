"""Named queries over the given tables and their SQL definitions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hdvec.functions import metrics as M
from hdvec.operators import codetree, pq, search, sparse
from hdvec.plans.scratch import materialise

K, PARTS, CENTROIDS = 10, 8, 16
_Q, _O = {}, {}


def query(sql: str | None = None, name: str | None = None):
    """Register a function as a named query, with the SQL that defines its result."""

    def add(f):
        key = name or f.__name__
        _Q[key] = f
        if sql:
            _O[key] = sql
        return f

    return add


def queries() -> dict:
    from hdvec import surroundings, workloads_more, workloads_text  # noqa: F401  they register their own

    return dict(_Q)


def oracles() -> dict[str, str]:
    queries()
    return dict(_O)


def read(spark: SparkSession, d: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{table}.parquet")


def vectors(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "embeddings").select(F.col("vec_id").alias("obj_id"), F.col("embedding").alias("vec"))


def split(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """(base, query set): every vector whose id is divisible by 100, against all vectors (itself included)."""
    v = vectors(spark, d)
    return v, v.where("obj_id % 100 = 0").withColumnRenamed("obj_id", "query_id")


def _r(df: DataFrame, col: str = "dist") -> DataFrame:
    return df.withColumn(col, F.round(col, 6))


V = "v AS (SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings)"
ABS = "list_transform(range(1, len(q.v) + 1), lambda i: abs(q.v[i] - b.v[i]))"
VALUE = {
    "l2": "list_distance(q.v, b.v)",
    "cosine": "list_cosine_similarity(q.v, b.v)",
    "dot": "list_inner_product(q.v, b.v)",
    "l1": f"list_sum({ABS})",
    "linf": f"list_max({ABS})",
    "lp": "pow(list_sum(list_transform(range(1, len(q.v) + 1), lambda i: pow(abs(q.v[i] - b.v[i]), 3))), 1.0 / 3)",
}


def _knn_sql(metric: str) -> str:
    way = "DESC" if metric in M.SIMILARITIES else "ASC"
    return f"""WITH {V}, d AS (SELECT q.id AS query_id, b.id AS obj_id, {VALUE[metric]} AS x FROM v q, v b WHERE q.id % 100 = 0),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY x {way}, obj_id) AS INT) AS rank FROM d)
SELECT query_id, obj_id, round(x, 6) AS dist, rank FROM r WHERE rank <= {K}"""


def _add_knn(metric: str, p: float = 2.0) -> None:
    query(_knn_sql(metric), f"knn_{metric}")(lambda spark, d: _r(search.knn_search(*split(spark, d), K, metric, p)))


for _metric, _p in (("l2", 2.0), ("cosine", 2.0), ("dot", 2.0), ("l1", 1.0), ("linf", 2.0), ("lp", 3.0)):
    _add_knn(_metric, _p)


def _range_sql(metric: str, test: str) -> str:
    return f"WITH {V} SELECT q.id AS query_id, b.id AS obj_id, round({VALUE[metric]}, 6) AS dist FROM v q, v b WHERE q.id % 100 = 0 AND {VALUE[metric]} {test}"


@query(_range_sql("l2", "< 1.3"))
def range_l2(spark, d):
    return _r(search.range_search(*split(spark, d), 1.3))


@query(_range_sql("l2", "<= 1.3"))
def range_inclusive(spark, d):
    return _r(search.range_search(*split(spark, d), 1.3, inclusive=True))


@query(_range_sql("cosine", "> 0.2"))
def range_cosine(spark, d):
    return _r(search.range_search(*split(spark, d), 0.2, "cosine"))


@query(f"WITH {V}, u AS (SELECT id, list_transform(v, lambda x: x / sqrt(list_inner_product(v, v))) AS v FROM v) SELECT q.id AS query_id, b.id AS obj_id, round(list_cosine_similarity(q.v, b.v), 6) AS sim, round(1 - pow(list_distance(q.v, b.v), 2) / 2, 6) AS from_l2 FROM u q, u b WHERE q.id % 100 = 0")
def cosine_from_l2(spark, d):
    base, q = split(spark, d)
    both = M.normalise(base).join(F.broadcast(M.normalise(q).withColumnRenamed("vec", "q")), F.lit(True))
    return both.select("query_id", "obj_id", F.round(M.cosine("vec", "q"), 6).alias("sim"), F.round(1 - F.pow(M.l2("vec", "q"), 2) / 2, 6).alias("from_l2"))


def _join_sql(test: str) -> str:
    return f"WITH {V} SELECT q.id AS l_id, b.id AS r_id, round(list_distance(q.v, b.v), 6) AS dist FROM v q, v b WHERE {test} AND list_distance(q.v, b.v) < 1.1"


@query(_join_sql("q.id < b.id"))
def selfjoin_l2(spark, d):
    return _r(search.similarity_join(vectors(spark, d), None, 1.1))


@query(_join_sql("q.id % 2 = 0 AND b.id % 2 = 1"))
def join_l2(spark, d):
    v = vectors(spark, d)
    return _r(search.similarity_join(v.where("obj_id % 2 = 0"), v.where("obj_id % 2 = 1"), 1.1))


@query(f"WITH {V} SELECT q.id AS l_id, b.id AS r_id, round(list_cosine_similarity(q.v, b.v), 6) AS dist FROM v q, v b WHERE q.id < b.id AND list_cosine_similarity(q.v, b.v) > 0.4")
def selfjoin_cosine(spark, d):
    return _r(search.similarity_join(vectors(spark, d), None, 0.4, "cosine"))


@query(_join_sql("q.id < b.id"))
def join_per_search(spark, d):
    return _r(search.join_per_search(vectors(spark, d), None, 1.1))


@query(f"""WITH {V}, d AS (SELECT q.id AS l_id, b.id AS r_id, list_distance(q.v, b.v) AS x FROM v q, v b WHERE q.id <> b.id),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY l_id ORDER BY x, r_id) AS INT) AS rank FROM d) SELECT l_id, r_id, round(x, 6) AS dist, rank FROM r WHERE rank <= 5""")
def selfknnjoin(spark, d):
    return _r(search.knn_join(vectors(spark, d), None, 5))


@query(f"""WITH {V}, d AS (SELECT q.id AS l_id, b.id AS r_id, list_distance(q.v, b.v) AS x FROM v q, v b WHERE q.id % 2 = 0 AND b.id % 2 = 1),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY l_id ORDER BY x, r_id) AS INT) AS rank FROM d) SELECT l_id, r_id, round(x, 6) AS dist, rank FROM r WHERE rank <= 5""")
def knnjoin(spark, d):
    v = vectors(spark, d)
    return _r(search.knn_join(v.where("obj_id % 2 = 0"), v.where("obj_id % 2 = 1"), 5))


def components_sql(edges: str, nodes: str) -> str:
    """SQL: obj_id, cluster_id from CTE bodies ``edges`` (a, b) and ``nodes`` (id)."""
    return f"""e0 AS ({edges}), e AS (SELECT a, b FROM e0 UNION SELECT b, a FROM e0),
walk(id, pos) AS (SELECT id, id FROM ({nodes}) UNION SELECT walk.id, e.b FROM walk JOIN e ON e.a = walk.pos),
comp AS (SELECT id AS obj_id, min(pos) AS cluster_id FROM walk GROUP BY id)"""


L2_EDGES = "SELECT x.id AS a, y.id AS b FROM v x, v y WHERE x.id < y.id AND list_distance(x.v, y.v) < 1.1"
GROUP_SQL = f"WITH RECURSIVE {V}, {components_sql(L2_EDGES, 'SELECT id FROM v')} SELECT obj_id, cluster_id FROM comp"


@query(GROUP_SQL)
def groupby_l2(spark, d):
    return search.similarity_groupby(vectors(spark, d), 1.1)


@query(GROUP_SQL)
def groupby_per_search(spark, d):
    return search.similarity_groupby(vectors(spark, d), 1.1, strategy="per_search")


_KNN3 = "SELECT l, r FROM (SELECT x.id AS l, y.id AS r, row_number() OVER (PARTITION BY x.id ORDER BY list_distance(x.v, y.v), y.id) AS n FROM v x, v y WHERE x.id <> y.id) WHERE n <= 3"


@query(f"WITH RECURSIVE {V}, k AS ({_KNN3}), {components_sql('SELECT k.l AS a, k.r AS b FROM k JOIN k o ON o.l = k.r AND o.r = k.l', 'SELECT id FROM v')} SELECT obj_id, cluster_id FROM comp")
def groupby_knn(spark, d):
    return search.similarity_groupby(vectors(spark, d), k=3, mutual=True)


@query(f"""WITH RECURSIVE {V}, {components_sql(L2_EDGES, 'SELECT id FROM v')},
r AS (SELECT obj_id, cluster_id, p_retailprice, row_number() OVER (PARTITION BY cluster_id ORDER BY p_retailprice, obj_id) AS n FROM comp JOIN part ON p_partkey = obj_id)
SELECT obj_id, cluster_id, p_retailprice FROM r WHERE n = 1""")
def dedup_products(spark, d):
    goods = vectors(spark, d).join(read(spark, d, "part"), F.col("p_partkey") == F.col("obj_id"))
    return search.deduplicate(goods, search.similarity_groupby(vectors(spark, d), 1.1), ["p_retailprice"]).select("obj_id", "cluster_id", "p_retailprice")


@query(f"""WITH RECURSIVE {V}, {components_sql(L2_EDGES, 'SELECT id FROM v')}
SELECT cluster_id, count(*) AS n, min(p_retailprice) AS least, max(p_retailprice) AS most FROM comp JOIN part ON p_partkey = obj_id GROUP BY cluster_id""")
def cluster_agg(spark, d):
    goods = search.similarity_groupby(vectors(spark, d), 1.1).join(read(spark, d, "part"), F.col("p_partkey") == F.col("obj_id"))
    return goods.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n"), F.min("p_retailprice").alias("least"), F.max("p_retailprice").alias("most"))


# --- sparse -------------------------------------------------------------------------------

WORDS = r"list_filter(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> '')"
SETS = f"t AS (SELECT doc_id AS id, unnest(list_distinct({WORDS})) AS term FROM documents), n AS (SELECT id, count(*) AS n FROM t GROUP BY id)"
OVERLAPS = f"{SETS}, o AS (SELECT x.id AS l_id, y.id AS r_id, count(*) AS overlap FROM t x JOIN t y ON x.term = y.term AND x.id < y.id GROUP BY ALL), p AS (SELECT l_id, r_id, overlap, a.n + b.n - overlap AS union_size, overlap / (a.n + b.n - overlap) AS sim FROM o JOIN n a ON a.id = l_id JOIN n b ON b.id = r_id)"


def doc_sets(spark, d):
    return sparse.set_rows(sparse.tokens(read(spark, d, "documents")))


@query(f"WITH {SETS} SELECT term, count(*) AS df FROM t GROUP BY term")
def term_order(spark, d):
    return sparse.term_order(doc_sets(spark, d))


@query(f"WITH {SETS}, f AS (SELECT term, count(*) AS df FROM t GROUP BY term) SELECT id AS obj_id, term, CAST(n AS INT) AS n, df FROM t JOIN n USING (id) JOIN f USING (term)")
def postings(spark, d):
    return sparse.postings(doc_sets(spark, d)).select("obj_id", "term", "n", "df")


def _jaccard_sql(test: str) -> str:
    return f"WITH {OVERLAPS} SELECT l_id, r_id, overlap, CAST(union_size AS BIGINT) AS union_size, round(sim, 6) AS sim FROM p WHERE {test}"


for _num, _test, _incl, _name in ((5, "overlap * 10 >= union_size * 5", True, "jaccard_join"), (8, "overlap * 10 >= union_size * 8", True, "jaccard_join_80"), (3, "overlap * 10 > union_size * 3", False, "jaccard_join_strict")):
    query(_jaccard_sql(_test), _name)(lambda spark, d, n=_num, i=_incl: _r(sparse.jaccard_join(doc_sets(spark, d), None, n, 10, i), "sim"))


@query(f"""WITH {SETS}, f AS (SELECT term, count(*) AS df FROM t GROUP BY term),
x AS (SELECT id, term, n, row_number() OVER (PARTITION BY id ORDER BY df, term) AS place FROM t JOIN n USING (id) JOIN f USING (term)),
y AS (SELECT * FROM x WHERE place <= n - (n * 7 + 9) // 10 + 1)
SELECT DISTINCT a.id AS l_id, b.id AS r_id FROM y a JOIN y b ON a.term = b.term AND a.id < b.id WHERE least(a.n, b.n) * 10 >= greatest(a.n, b.n) * 7""")
def prefix_candidates(spark, d):
    return sparse.jaccard_candidates(doc_sets(spark, d), None, 7, 10, True, positional=False)


@query(f"WITH RECURSIVE {OVERLAPS}, {components_sql('SELECT l_id AS a, r_id AS b FROM p WHERE overlap * 2 >= union_size', 'SELECT doc_id AS id FROM documents')} SELECT obj_id, cluster_id FROM comp")
def jaccard_groupby(spark, d):
    nodes = read(spark, d, "documents").select(F.col("doc_id").alias("obj_id"))
    return search.groupby_pairs(nodes, sparse.jaccard_join(doc_sets(spark, d), None, 1, 2))


_SEARCH = f"{SETS}, h AS (SELECT q.id AS query_id, b.id AS obj_id, count(*) AS o FROM t q JOIN t b ON q.term = b.term WHERE q.id % 100 = 0 GROUP BY ALL), s AS (SELECT query_id, obj_id, o, a.n + b.n - o AS u FROM h JOIN n a ON a.id = query_id JOIN n b ON b.id = obj_id)"


@query(f"WITH {_SEARCH}, r AS (SELECT query_id, obj_id, o / u AS sim, CAST(row_number() OVER (PARTITION BY query_id ORDER BY o / u DESC, obj_id) AS INT) AS rank FROM s) SELECT query_id, obj_id, round(sim, 6) AS sim, rank FROM r WHERE rank <= 10")
def jaccard_knn(spark, d):
    rows = doc_sets(spark, d)
    return _r(sparse.jaccard_search(rows, rows.where("obj_id % 100 = 0"), k=10), "sim")


@query(f"WITH {_SEARCH} SELECT query_id, obj_id, round(o / u, 6) AS sim FROM s WHERE o * 10 > u * 1")
def jaccard_range(spark, d):
    rows = doc_sets(spark, d)
    return _r(sparse.jaccard_search(rows, rows.where("obj_id % 100 = 0"), num=1, den=10), "sim")


TFIDF = f"""k AS (SELECT doc_id AS id, unnest({WORDS}) AS term FROM documents), tf AS (SELECT id, term, count(*) AS tf FROM k GROUP BY ALL),
f AS (SELECT term, count(*) AS df FROM tf GROUP BY term),
w0 AS (SELECT id, term, tf, df, tf * ln(((SELECT count(*) FROM documents) + 1.0) / (df + 1.0)) AS w FROM tf JOIN f USING (term)),
nn AS (SELECT id, sqrt(sum(w * w)) AS norm FROM w0 WHERE w > 0 GROUP BY id),
w AS (SELECT id, term, tf, df, w / norm AS w FROM w0 JOIN nn USING (id) WHERE w > 0)"""


@query(f"WITH {TFIDF} SELECT id AS obj_id, term, tf, df, round(w, 6) AS w FROM w")
def tfidf_weights(spark, d):
    return _r(sparse.tfidf(read(spark, d, "documents")), "w")


@query(f"WITH {TFIDF}, s AS (SELECT x.id AS l_id, y.id AS r_id, sum(x.w * y.w) AS sim FROM w x JOIN w y ON x.term = y.term AND x.id < y.id GROUP BY ALL) SELECT l_id, r_id, round(sim, 6) AS sim FROM s WHERE sim > 0.5")
def tfidf_cosine_join(spark, d):
    return _r(sparse.tfidf_cosine_join(read(spark, d, "documents"), 0.5), "sim")


TFIDF_KNN = f"""WITH {TFIDF}, s AS (SELECT x.id AS query_id, y.id AS obj_id, sum(x.w * y.w) AS sim FROM w x JOIN w y ON x.term = y.term AND x.id <> y.id WHERE x.id % 100 = 0 GROUP BY ALL),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY round(sim, 9) DESC, obj_id) AS INT) AS rank FROM s) SELECT query_id, obj_id, round(sim, 6) AS sim, rank FROM r WHERE rank <= 10"""


@query(TFIDF_KNN)
def tfidf_knn(spark, d):
    vectors = sparse.tfidf_vectors(read(spark, d, "documents"))
    return _r(sparse.nearest_vectors(vectors, vectors.where("obj_id % 100 = 0"), 10), "sim")


@query(TFIDF_KNN)
def tfidf_knn_early(spark, d):
    vectors = sparse.tfidf_vectors(read(spark, d, "documents"))
    return _r(sparse.nearest_vectors_early(vectors, vectors.where("obj_id % 100 = 0"), 10), "sim")


@query()
def tfidf_early_counters(spark, d):
    """Postings of the queries' terms, and those that the search with early stop accumulates."""
    vectors = sparse.tfidf_vectors(read(spark, d, "documents"))
    terms = sparse.early_stop_terms(vectors, vectors.where("obj_id % 100 = 0"), 10)
    return terms.agg(F.count(F.lit(1)).alias("n_terms"), F.sum("n_objs").alias("postings"), F.sum(F.expr("CASE WHEN read THEN n_objs ELSE 0 END")).alias("postings_read"), F.sum(F.expr("CASE WHEN rest >= 0.5 THEN n_objs ELSE 0 END")).alias("postings_first_pass"))


BASKETS = "t AS (SELECT DISTINCT o_custkey AS id, l_partkey AS term FROM orders JOIN lineitem ON l_orderkey = o_orderkey), n AS (SELECT id, count(*) AS n FROM t GROUP BY id)"


def baskets(spark, d):
    rows = read(spark, d, "orders").join(read(spark, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"))
    return rows.groupBy(F.col("o_custkey").alias("obj_id"), F.col("l_partkey").alias("term")).agg(F.sum("l_quantity").alias("w"))


def basket_sets(spark, d):
    t = baskets(spark, d).select("obj_id", "term")
    return t.join(t.groupBy("obj_id").agg(F.count(F.lit(1)).cast("int").alias("n")), "obj_id")


for _test, _incl, _name in ((">", False, "basket_join"), (">=", True, "basket_join_inclusive")):
    query(
        f"WITH {BASKETS}, o AS (SELECT x.id AS l_id, y.id AS r_id, count(*) AS overlap FROM t x JOIN t y ON x.term = y.term AND x.id < y.id GROUP BY ALL) SELECT l_id, r_id, overlap, CAST(a.n + b.n - overlap AS BIGINT) AS union_size, round(overlap / (a.n + b.n - overlap), 6) AS sim FROM o JOIN n a ON a.id = l_id JOIN n b ON b.id = r_id WHERE overlap * 50 {_test} (a.n + b.n - overlap) * 3",
        _name,
    )(lambda spark, d, i=_incl: _r(sparse.jaccard_join(basket_sets(spark, d), None, 3, 50, i), "sim"))


@query("""WITH t AS (SELECT o_custkey AS id, l_partkey AS term, sum(l_quantity) AS w FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL), n AS (SELECT id, sum(w) AS n FROM t GROUP BY id),
o AS (SELECT x.id AS l_id, y.id AS r_id, sum(least(x.w, y.w)) AS low FROM t x JOIN t y ON x.term = y.term AND x.id < y.id GROUP BY ALL)
SELECT l_id, r_id, round(low / (a.n + b.n - low), 6) AS sim FROM o JOIN n a ON a.id = l_id JOIN n b ON b.id = r_id WHERE low / (a.n + b.n - low) > 0.0601""")
def wjaccard_join(spark, d):
    return _r(sparse.weighted_jaccard_join(baskets(spark, d), 0.0601), "sim")


@query(f"""WITH a AS (SELECT item_id AS id, unnest(list_distinct({WORDS})) AS term FROM benchmark), b AS (SELECT doc_id AS id, unnest(list_distinct({WORDS})) AS term FROM documents),
na AS (SELECT id, count(*) AS n FROM a GROUP BY id), nb AS (SELECT id, count(*) AS n FROM b GROUP BY id),
o AS (SELECT a.id AS l_id, b.id AS r_id, count(*) AS overlap FROM a JOIN b USING (term) GROUP BY ALL)
SELECT l_id, r_id, overlap, CAST(na.n + nb.n - overlap AS BIGINT) AS union_size, round(overlap / (na.n + nb.n - overlap), 6) AS sim FROM o JOIN na ON na.id = l_id JOIN nb ON nb.id = r_id WHERE overlap * 10 >= (na.n + nb.n - overlap) * 2""")
def passage_join(spark, d):
    items = sparse.set_rows(sparse.tokens(read(spark, d, "benchmark"), "item_id"))
    return _r(sparse.jaccard_join(items, doc_sets(spark, d), 2, 10), "sim")


# --- codes and the code tree --------------------------------------------------------------


def _pq_sql(k: int) -> str:
    sq = "list_sum(list_transform(range(1, 9), lambda i: (x.p[i] - c.p[i]) * (x.p[i] - c.p[i])))"
    return f"""{V}, pv AS (SELECT id, m, v[m * 8 + 1:m * 8 + 8] AS p FROM v, range(8) r(m)),
book AS (SELECT id AS cid, row_number() OVER (ORDER BY id) - 1 AS c FROM v ORDER BY id LIMIT {k}),
cb AS (SELECT c, m, p FROM book JOIN pv ON pv.id = cid),
sq AS (SELECT x.id, x.m, c.c, {sq} AS d FROM pv x JOIN cb c ON c.m = x.m),
enc AS (SELECT id, m, c, d FROM (SELECT *, row_number() OVER (PARTITION BY id, m ORDER BY d, c) AS n FROM sq) WHERE n = 1),
tab AS (SELECT id AS query_id, m, c, CAST(round(d * 1073741824) AS BIGINT) AS e FROM sq WHERE id % 100 = 0),
adc AS (SELECT query_id, enc.id AS obj_id, sqrt(sum(e) / 1073741824.0) AS dist FROM tab JOIN enc ON enc.m = tab.m AND enc.c = tab.c GROUP BY ALL)"""


PQ = _pq_sql(CENTROIDS)
ADC_KNN = f"WITH {PQ}, r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY dist, obj_id) AS INT) AS rank FROM adc) SELECT query_id, obj_id, round(dist, 6) AS dist, rank FROM r WHERE rank <= {K}"


def book(spark, d, k=CENTROIDS):
    return pq.first_codebook(vectors(spark, d), PARTS, k)


def tree(spark, d, k=CENTROIDS, **how):
    return codetree.build(split(spark, d)[0], book(spark, d, k), **how)


@query(f"WITH {PQ} SELECT id AS obj_id, list(CAST(c AS INT) ORDER BY m) AS code, round(sqrt(sum(d)), 6) AS err FROM enc GROUP BY id")
def pq_encode(spark, d):
    return _r(pq.encode(vectors(spark, d), book(spark, d)), "err")


@query(f"WITH {PQ} SELECT enc.id AS obj_id, round(sqrt(sum(d)), 6) AS err FROM enc GROUP BY enc.id")
def pq_decode_error(spark, d):
    b, v = book(spark, d), vectors(spark, d)
    back = pq.decode(pq.encode(v, b), b, 64).withColumnRenamed("vec", "back")
    return v.join(back, "obj_id").select("obj_id", F.round(M.l2("vec", "back"), 6).alias("err"))


@query(f"WITH {PQ} SELECT query_id, CAST(m AS INT) AS part, CAST(c AS INT) AS centroid, e AS entry FROM tab")
def pq_table(spark, d):
    b, q = book(spark, d), split(spark, d)[1]
    rows = [(int(i), m, c, int(e)) for ids, x in search.query_blocks(q) for i, v in zip(ids, x) for m, row in enumerate(pq.lookup_table(v, b)) for c, e in enumerate(row)]
    return spark.createDataFrame(rows, "query_id long, part int, centroid int, entry long")


@query(ADC_KNN)
def adc_knn(spark, d):
    base, q = split(spark, d)
    b = book(spark, d)
    return _r(pq.adc_scan(pq.encode(base, b), q, b, k=K))


@query(f"WITH {PQ} SELECT query_id, obj_id, round(dist, 6) AS dist FROM adc WHERE dist < 1.2")
def adc_range(spark, d):
    base, q = split(spark, d)
    b = book(spark, d)
    return _r(pq.adc_scan(pq.encode(base, b), q, b, threshold=1.2))


@query(f"""WITH {PQ}, s AS (SELECT x.m, x.c AS a, c.c AS b, list_sum(list_transform(range(1, 9), lambda i: (x.p[i] - c.p[i]) * (x.p[i] - c.p[i]))) AS d FROM cb x JOIN cb c ON c.m = x.m)
SELECT x.id AS l_id, y.id AS r_id, round(sqrt(sum(s.d)), 6) AS dist, CAST(sum(CASE WHEN x.c <> y.c THEN 1 ELSE 0 END) AS INT) AS diffs FROM enc x JOIN enc y ON y.m = x.m AND x.id <> y.id AND x.id % 100 = 0 JOIN s ON s.m = x.m AND s.a = x.c AND s.b = y.c GROUP BY ALL""")
def sdc_pairs(spark, d):
    b, v = book(spark, d), vectors(spark, d)
    flat = F.array(*[F.array(*[F.array(*map(F.lit, r.tolist())) for r in part]) for part in pq.centroid_table(b)])
    codes = materialise(pq.encode(v, b).select("obj_id", "code"), "codes")
    pairs = codes.toDF("r_id", "b").join(F.broadcast(codes.where("obj_id % 100 = 0").toDF("l_id", "a")), F.col("l_id") != F.col("r_id"))
    entry = F.transform(F.arrays_zip("a", "b"), lambda x, m: F.get(F.get(F.get(flat, m), x["a"]), x["b"]))
    total = F.aggregate(entry, F.lit(0.0), lambda s, x: s + x)
    return pairs.select("l_id", "r_id", F.round(F.sqrt(total), 6).alias("dist"), pq.code_diff("a", "b").alias("diffs"))


@query(f"WITH {_pq_sql(4)}, k AS (SELECT id, list(CAST(c AS INT) ORDER BY m) AS code FROM enc GROUP BY id) SELECT code, list(id ORDER BY id) AS members, count(*) AS n FROM k GROUP BY code")
def code_groups(spark, d):
    b = book(spark, d, 4)
    return pq.group_codes(pq.encode(vectors(spark, d), b)).select("code", "members", "n")


@query(f"""WITH {PQ}, a AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, obj_id) AS n FROM adc),
f AS (SELECT a.query_id, a.obj_id, list_distance(q.v, b.v) AS x FROM a JOIN v q ON q.id = a.query_id JOIN v b ON b.id = a.obj_id WHERE n <= 50),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY x, obj_id) AS INT) AS rank FROM f) SELECT query_id, obj_id, round(x, 6) AS dist, rank FROM r WHERE rank <= {K}""")
def pq_refined_knn(spark, d):
    base, q = split(spark, d)
    b = book(spark, d)
    return _r(pq.refine(pq.adc_scan(pq.encode(base, b), q, b, k=50), base, q, K))


query(ADC_KNN, "tree_knn")(lambda spark, d: _r(codetree.knn(tree(spark, d), split(spark, d)[1], K)))
query(ADC_KNN, "tree_knn_noprune")(lambda spark, d: _r(codetree.knn(tree(spark, d), split(spark, d)[1], K, prune=False)))
query(ADC_KNN, "tree_knn_noshare")(lambda spark, d: _r(codetree.knn(tree(spark, d), split(spark, d)[1], K, share=False)))
query(ADC_KNN, "scatter_knn")(lambda spark, d: _r(codetree.knn(tree(spark, d, cells=8), split(spark, d)[1], K)))
query(ADC_KNN, "filter_tree_knn")(lambda spark, d: _r(codetree.knn(tree(spark, d, k=CENTROIDS, max_subtree=16), split(spark, d)[1], K, scheme="filter_tree")))
query(_knn_sql("l2"), "tree_exact_knn")(lambda spark, d: _r(codetree.knn(tree(spark, d), split(spark, d)[1], K, base=split(spark, d)[0])))
query(_knn_sql("l2"), "filter_tree_exact_knn")(lambda spark, d: _r(codetree.knn(tree(spark, d, max_subtree=16), split(spark, d)[1], K, base=split(spark, d)[0], scheme="filter_tree")))
query(_range_sql("l2", "< 1.3"), "tree_exact_range")(lambda spark, d: _r(codetree.within(tree(spark, d), split(spark, d)[1], 1.3, base=split(spark, d)[0])))
query(f"WITH {PQ} SELECT query_id, obj_id, round(dist, 6) AS dist FROM adc WHERE dist < 1.2", "tree_range")(lambda spark, d: _r(codetree.within(tree(spark, d), split(spark, d)[1], 1.2)))


query(_knn_sql("l2"), "pq_exact_knn")(lambda spark, d: _r(pq.exact_scan(pq.encode(vectors(spark, d), book(spark, d)), vectors(spark, d), split(spark, d)[1], book(spark, d), K)))


@query(_join_sql("q.id < b.id"))
def tree_join(spark, d):
    """The similarity self-join as searches of the code tree."""
    return _r(codetree.self_join(tree(spark, d), vectors(spark, d), 1.1))


@query(_join_sql("q.id < b.id"))
def tree_join_routed(spark, d):
    """The same with the queries as a table that meets the cells in an equi-join."""
    return _r(codetree.self_join(tree(spark, d, cells=8), vectors(spark, d), 1.1, query_bytes=0))


@query(f"""WITH {V}, d AS (SELECT q.id AS l_id, b.id AS r_id, list_distance(q.v, b.v) AS x FROM v q, v b WHERE q.id <> b.id),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY l_id ORDER BY x, r_id) AS INT) AS rank FROM d) SELECT l_id, r_id, round(x, 6) AS dist, rank FROM r WHERE rank <= 5""")
def tree_knn_join(spark, d):
    """The self k-NN join through the index, the queries routed as a table."""
    return _r(codetree.knn_join(tree(spark, d, cells=4), vectors(spark, d), vectors(spark, d), 5, own=True, query_bytes=0))


@query(GROUP_SQL)
def tree_groupby(spark, d):
    return codetree.groupby(tree(spark, d), vectors(spark, d), 1.1)


query(_knn_sql("l2"), "tree_knn_routed")(lambda spark, d: _r(codetree.knn(tree(spark, d, cells=8), split(spark, d)[1], K, base=split(spark, d)[0], query_bytes=0)))


@query(f"WITH {_pq_sql(4)}, k AS (SELECT id, list(CAST(c AS INT) ORDER BY m) AS code FROM enc GROUP BY id) SELECT x.id AS l_id, y.id AS r_id, CAST(list_sum(list_transform(range(1, 9), lambda i: CAST(x.code[i] <> y.code[i] AS INT))) AS INT) AS diffs FROM k x JOIN k y ON x.id <> y.id AND x.id % 100 = 0")
def code_diffs(spark, d):
    """Edge weights of the code graph, from every hundredth vector's code."""
    codes = materialise(pq.encode(vectors(spark, d), book(spark, d, 4)).select("obj_id", "code"), "codes")
    pairs = codes.toDF("r_id", "b").join(F.broadcast(codes.where("obj_id % 100 = 0").toDF("l_id", "a")), F.col("l_id") != F.col("r_id"))
    return pairs.select("l_id", "r_id", pq.code_diff("a", "b").alias("diffs"))


@query(f"""WITH RECURSIVE {_pq_sql(4)}, k AS (SELECT id, list(CAST(c AS INT) ORDER BY m) AS code FROM enc GROUP BY id), u AS (SELECT min(id) AS id, code FROM k GROUP BY code),
df AS (SELECT x.id AS a, y.id AS b, list_sum(list_transform(range(1, 9), lambda i: CAST(x.code[i] <> y.code[i] AS INT))) AS w FROM u x JOIN u y ON x.id <> y.id),
lv(h) AS (SELECT unnest(range(0, 8))),
walk(h, id, pos) AS (SELECT h, id, id FROM lv, u UNION SELECT walk.h, walk.id, df.b FROM walk JOIN df ON df.a = walk.pos AND df.w <= walk.h),
c AS (SELECT h, id, min(pos) AS root FROM walk GROUP BY h, id)
SELECT (SELECT count(*) FROM u) AS n_codes, CAST(sum(n - 1) AS BIGINT) AS weight FROM (SELECT h, count(DISTINCT root) AS n FROM c GROUP BY h)""")
def tree_weight(spark, d):
    t = codetree.build(vectors(spark, d), book(spark, d, 4), max_diff=PARTS)
    return t.nodes().agg(F.count(F.lit(1)).alias("n_codes"), F.sum(F.when(F.col("parent") >= 0, F.col("w")).otherwise(0)).cast("long").alias("weight"))


PLANTED = "f AS (SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings), g AS (SELECT 25 * i + j AS id, x.v AS a, y.v AS b FROM range(40) r(i), range(25) s(j), f x, f y WHERE x.id = i AND y.id = 100 + (7 * i + 13 * j) % ((SELECT count(*) FROM f) - 100)), v AS (SELECT id, list_transform(range(1, 65), lambda k: a[k] + {a} * b[k]) AS v FROM g)"


def planted(spark, d, a: float) -> DataFrame:
    """obj_id, vec: 40 clusters of 25 vectors, ``a`` times another vector around the first 40."""
    v = vectors(spark, d)
    n = v.count() - 100
    grid = spark.range(40 * 25).select(F.col("id").alias("obj_id"), F.expr("id div 25").alias("i"), F.expr("id % 25").alias("j"))
    near = grid.withColumn("o", 100 + (7 * F.col("i") + 13 * F.col("j")) % n)
    full = near.join(v.toDF("i", "va"), "i").join(v.toDF("o", "vb"), "o")
    return full.select("obj_id", F.zip_with("va", "vb", lambda x, y: x.cast("double") + F.lit(a) * y.cast("double")).alias("vec"))


@query(f"WITH RECURSIVE {PLANTED.format(a=0.16)}, {components_sql('SELECT x.id AS a, y.id AS b FROM v x, v y WHERE x.id < y.id AND list_distance(x.v, y.v) < 0.5', 'SELECT id FROM v')} SELECT obj_id, cluster_id FROM comp")
def planted_groupby(spark, d):
    return search.similarity_groupby(planted(spark, d, 0.16), 0.5)


@query(f"WITH {PLANTED.format(a=0.4)}, x AS (SELECT q.id AS query_id, b.id AS obj_id, list_distance(q.v, b.v) AS x FROM v q, v b WHERE q.id % 100 = 0), r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY x, obj_id) AS INT) AS rank FROM x) SELECT query_id, obj_id, round(x, 6) AS dist, rank FROM r WHERE rank <= {K}")
def planted_knn(spark, d):
    v = planted(spark, d, 0.4)
    q = v.where("obj_id % 100 = 0").withColumnRenamed("obj_id", "query_id")
    return _r(codetree.knn(codetree.build(v, pq.train_codebook(v, PARTS, CENTROIDS)), q, K, base=v))


@query()
def tree_counters(spark, d):
    """Lookups, visits, contacts and rows returned per variant, on the given vectors and on planted clusters."""
    from functools import reduce

    v = planted(spark, d, 0.4)
    pv = (v, v.where("obj_id % 100 = 0").withColumnRenamed("obj_id", "query_id"))
    out = []
    for name, (base, q), b in (("given", split(spark, d), book(spark, d)), ("given_coarse", split(spark, d), book(spark, d, 4)), ("planted", pv, pq.train_codebook(v, PARTS, CENTROIDS))):
        t = codetree.build(base, b, max_subtree=32)
        for share, prune, scheme in ((False, False, "scatter"), (True, False, "scatter"), (False, True, "scatter"), (True, True, "scatter"), (True, True, "filter_tree")):
            c = codetree.counters(t, q, k=K, share=share, prune=prune, scheme=scheme)
            out.append(c.agg(*[F.avg(x).alias(x) for x in ("lookups", "visited", "pruned", "contacts", "returned")]).select(F.lit(name).alias("data"), F.lit(share).alias("share"), F.lit(prune).alias("prune"), F.lit(scheme).alias("scheme"), "*", F.lit(t.nodes().count() * PARTS).alias("plain_lookups")))
    return reduce(DataFrame.unionByName, out)


@query("SELECT vec_id AS query_id, CAST(((vec_id * 2654435761) % 4294967296 // 256) % 8 AS INT) AS machine FROM embeddings")
def coordinator_of(spark, d):
    return vectors(spark, d).select(F.col("obj_id").alias("query_id"), codetree.coordinator(F.col("obj_id"), 8).alias("machine"))


@query("SELECT vec_id AS query_id, CAST(8 AS BIGINT) AS contacts FROM embeddings WHERE vec_id % 100 = 0")
def contacts_scatter(spark, d):
    return codetree.counters(tree(spark, d, cells=8), split(spark, d)[1], k=K, machines=8).select("query_id", "contacts")
