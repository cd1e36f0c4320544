"""Everyday operators around the methods: sources, joins, aggregates, windows, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from hdvec.functions import metrics
from hdvec.plans.scratch import scratch_path
from hdvec.workloads import query, read, vectors


def add(name: str, sql: str | None):
    return query(sql, name)


def _trip(df, fmt: str, **options):
    """Write in a format and read it again."""
    path = scratch_path(df.sparkSession, fmt)
    df.write.format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)


add("src_parquet", "SELECT vec_id, label FROM embeddings")(lambda s, d: read(s, d, "embeddings").select("vec_id", "label"))
add("src_csv", "SELECT p_partkey, p_name, p_retailprice FROM part")(lambda s, d: _trip(read(s, d, "part").select("p_partkey", "p_name", "p_retailprice"), "csv"))
add("src_json", "SELECT event_id, event_type, value FROM events")(lambda s, d: _trip(read(s, d, "events").select("event_id", "event_type", "value"), "json"))
add("src_text", "SELECT p_name AS value FROM part")(lambda s, d: _trip(read(s, d, "part").select(F.col("p_name").alias("value")), "text"))
add("src_orc", "SELECT vec_id, label FROM embeddings")(lambda s, d: _trip(read(s, d, "embeddings").select("vec_id", "label"), "orc"))
add("src_vector_text", "SELECT vec_id AS obj_id, len(embedding) AS dim FROM embeddings")(lambda s, d: read(s, d, "embeddings").select(F.col("vec_id").alias("obj_id"), F.size(F.from_json(F.to_json("embedding"), "array<double>")).cast("long").alias("dim")))


@add("sink_partitioned", "SELECT label, count(*) AS n FROM embeddings WHERE label < 3 GROUP BY label")
def sink_partitioned(spark, d):
    path = scratch_path(spark, "sink")
    read(spark, d, "embeddings").select("vec_id", "label").repartition("label").sortWithinPartitions("vec_id").write.partitionBy("label").parquet(path)
    return spark.read.parquet(path).where("label < 3").groupBy("label").agg(F.count(F.lit(1)).alias("n"))


add("proj_basic", "SELECT p_partkey AS id, CAST(p_size AS BIGINT) AS size, p_retailprice * 2 AS twice FROM part")(lambda s, d: read(s, d, "part").select(F.col("p_partkey").alias("id"), F.col("p_size").cast("long").alias("size"), (F.col("p_retailprice") * 2).alias("twice")))
add("flt_range", "SELECT p_partkey FROM part WHERE p_retailprice BETWEEN 910 AND 950")(lambda s, d: read(s, d, "part").where(F.col("p_retailprice").between(910, 950)).select("p_partkey"))
add("flt_in", "SELECT p_partkey FROM part WHERE p_brand IN ('Brand#13', 'Brand#21')")(lambda s, d: read(s, d, "part").where(F.col("p_brand").isin("Brand#13", "Brand#21")).select("p_partkey"))
add("flt_like", "SELECT p_partkey FROM part WHERE p_name LIKE '%red%'")(lambda s, d: read(s, d, "part").where(F.col("p_name").like("%red%")).select("p_partkey"))
add("flt_regex", "SELECT p_partkey FROM part WHERE regexp_matches(p_name, '^[a-m]')")(lambda s, d: read(s, d, "part").where(F.col("p_name").rlike("^[a-m]")).select("p_partkey"))
add("flt_bool", "SELECT p_partkey FROM part WHERE (p_size > 40 OR p_size < 5) AND NOT p_brand = 'Brand#13'")(lambda s, d: read(s, d, "part").where("(p_size > 40 OR p_size < 5) AND NOT p_brand = 'Brand#13'").select("p_partkey"))

_OL = "SELECT o_orderpriority, count(*) AS n, sum(l_quantity) AS qty FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL"


def _orders_lines(hint):
    def f(s, d):
        o, items = read(s, d, "orders").select("o_orderkey", "o_orderpriority"), read(s, d, "lineitem").select("l_orderkey", "l_quantity")
        return o.hint(hint).join(items, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))

    return f


add("jn_merge", _OL)(_orders_lines("merge"))
add("jn_shuffle_hash", _OL)(_orders_lines("shuffle_hash"))
add("jn_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON n_nationkey = c_nationkey GROUP BY ALL")(lambda s, d: read(s, d, "customer").join(F.broadcast(read(s, d, "nation")), F.col("n_nationkey") == F.col("c_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")))
_DL = "SELECT doc_id, quality FROM documents {how} JOIN labels USING (doc_id)"
for _how in ("left", "full"):
    add(f"jn_{_how}", _DL.format(how=_how.upper()))(lambda s, d, how=_how: read(s, d, "documents").select("doc_id").join(read(s, d, "labels").select("doc_id", "quality"), "doc_id", how))
add("jn_semi", "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)")(lambda s, d: read(s, d, "documents").join(read(s, d, "labels"), "doc_id", "left_semi").select("doc_id"))
add("jn_anti", "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)")(lambda s, d: read(s, d, "documents").join(read(s, d, "labels"), "doc_id", "left_anti").select("doc_id"))


@add("jn_range", "SELECT a.p_partkey AS l_id, b.p_partkey AS r_id FROM part a JOIN part b ON a.p_size = b.p_size AND abs(a.p_retailprice - b.p_retailprice) <= 0.5 AND a.p_partkey < b.p_partkey")
def jn_range(spark, d):
    """Prices within 0.5: a row's bucket and its neighbours, then the exact test."""
    p = read(spark, d, "part").select("p_partkey", "p_size", "p_retailprice", F.floor(F.col("p_retailprice") / 0.5).alias("k"))
    a = p.select(F.col("p_partkey").alias("l_id"), "p_size", F.col("p_retailprice").alias("x"), F.explode(F.expr("array(k - 1, k, k + 1)")).alias("k"))
    b = p.select(F.col("p_partkey").alias("r_id"), "p_size", F.col("p_retailprice").alias("y"), "k")
    return a.join(b, ["p_size", "k"]).where("l_id < r_id AND abs(x - y) <= 0.5").select("l_id", "r_id")


@add("jn_interval", "SELECT p.event_id AS a, c.event_id AS b FROM events p JOIN events c ON c.user_id = p.user_id AND c.ts > p.ts AND c.ts <= p.ts + INTERVAL 2 HOUR WHERE p.event_type = 'click' AND c.event_type = 'purchase'")
def jn_interval(spark, d):
    e = read(spark, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    e = e.withColumn("k", F.expr("t div 7200000000"))
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("ta"), F.explode(F.expr("array(k, k + 1)")).alias("k"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), "k")
    return a.join(b, ["user_id", "k"]).where("tb > ta AND tb <= ta + 7200000000").select("a", "b")


@add("jn_asof", "SELECT p.event_id, c.ts AS click_ts FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON c.user_id = p.user_id AND c.ts <= p.ts")
def jn_asof(spark, d):
    """The last click at or before each purchase: one window over the union."""
    e = read(spark, d, "events").where("event_type IN ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", F.expr("event_type = 'purchase'")).rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "click", F.col("ts")), ignorenulls=True).over(w)
    return e.withColumn("click_ts", last).where("event_type = 'purchase'").select("event_id", "click_ts")


add("agg_basic", "SELECT lang, count(*) AS n, sum(n_chars)::BIGINT AS chars, min(doc_id) AS lo, max(doc_id) AS hi FROM documents GROUP BY lang")(lambda s, d: read(s, d, "documents").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"), F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")))
add("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")(lambda s, d: read(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users")))
add("agg_hll", None)(lambda s, d: read(s, d, "events").groupBy("event_type").agg(F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("users")))
add("agg_percentile", "SELECT p_brand, round(quantile_cont(p_retailprice, 0.5), 6) AS median FROM part GROUP BY p_brand")(lambda s, d: read(s, d, "part").groupBy("p_brand").agg(F.round(F.percentile("p_retailprice", 0.5), 6).alias("median")))
add("agg_approx_percentile", None)(lambda s, d: read(s, d, "part").groupBy("p_brand").agg(F.percentile_approx("p_retailprice", 0.5).alias("median")))
add("agg_gsets", "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())")(lambda s, d: s.sql("SELECT p_brand, p_type, count(*) AS n FROM {part} GROUP BY GROUPING SETS ((p_brand), (p_type), ())", part=read(s, d, "part")))
add("agg_cube", "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_size)")(lambda s, d: read(s, d, "part").cube("p_brand", "p_size").agg(F.count(F.lit(1)).alias("n")))
add("agg_rollup", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name)")(lambda s, d: read(s, d, "customer").join(F.broadcast(read(s, d, "nation")), F.expr("n_nationkey = c_nationkey")).join(F.broadcast(read(s, d, "region")), F.expr("r_regionkey = n_regionkey")).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n")))
add("agg_minby", "SELECT p_brand, arg_min(p_partkey, (p_retailprice, p_partkey)) AS cheapest FROM part GROUP BY p_brand")(lambda s, d: read(s, d, "part").groupBy("p_brand").agg(F.min_by("p_partkey", F.struct("p_retailprice", "p_partkey")).alias("cheapest")))
add("agg_list", "SELECT label, list(vec_id ORDER BY vec_id) AS ids FROM embeddings GROUP BY label")(lambda s, d: read(s, d, "embeddings").groupBy("label").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")))
add("agg_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'view') GROUP BY user_id")(lambda s, d: read(s, d, "events").where("event_type IN ('click', 'view')").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0))
add("agg_vecmean", "SELECT label, CAST(i - 1 AS INT) AS dim, round(avg(e), 6) AS value FROM (SELECT label, unnest(range(1, 65)) AS i, unnest(CAST(embedding AS DOUBLE[])) AS e FROM embeddings) GROUP BY ALL")(lambda s, d: read(s, d, "embeddings").select("label", F.posexplode("embedding").alias("dim", "x")).groupBy("label", "dim").agg(F.round(F.avg(F.col("x").cast("double")), 6).alias("value")))



def _w():
    """Within a brand by price; made on use, as a window needs a session."""
    return Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")


add("win_rank", "SELECT p_partkey, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER w AS INT) AS rk, CAST(dense_rank() OVER w AS INT) AS dr, CAST(ntile(4) OVER w AS INT) AS nt FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey)")(lambda s, d: read(s, d, "part").select("p_partkey", F.row_number().over(_w()).alias("rn"), F.rank().over(_w()).alias("rk"), F.dense_rank().over(_w()).alias("dr"), F.ntile(4).over(_w()).alias("nt")))
add("win_offset", "SELECT p_partkey, lag(p_partkey) OVER w AS before, lead(p_partkey) OVER w AS after, first_value(p_partkey) OVER w AS first FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey)")(lambda s, d: read(s, d, "part").select("p_partkey", F.lag("p_partkey").over(_w()).alias("before"), F.lead("p_partkey").over(_w()).alias("after"), F.first("p_partkey").over(_w()).alias("first")))
add("win_rows", "SELECT p_partkey, sum(p_size) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey ROWS 2 PRECEDING)::BIGINT AS s FROM part")(lambda s, d: read(s, d, "part").select("p_partkey", F.sum("p_size").over(_w().rowsBetween(-2, 0)).alias("s")))
add("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM events")(lambda s, d: read(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)).alias("n")))
add("srt_global", "SELECT p_partkey, CAST(row_number() OVER (ORDER BY p_retailprice DESC, p_partkey) AS INT) AS place FROM part QUALIFY place <= 20")(lambda s, d: read(s, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(20).select("p_partkey", F.row_number().over(Window.orderBy(F.desc("p_retailprice"), "p_partkey")).alias("place")))
add("top_k", "SELECT p_partkey FROM part ORDER BY p_retailprice, p_partkey LIMIT 10 OFFSET 5")(lambda s, d: read(s, d, "part").orderBy("p_retailprice", "p_partkey").offset(5).limit(10).select("p_partkey"))
add("top_k_group", "SELECT p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) <= 2")(lambda s, d: read(s, d, "part").withColumn("rn", F.row_number().over(_w())).where("rn <= 2").select("p_partkey"))
_SETS = {"set_union": ("UNION", lambda a, b: a.union(b).distinct()), "set_union_all": ("UNION ALL", lambda a, b: a.union(b)), "set_intersect": ("INTERSECT", lambda a, b: a.intersect(b)), "set_except": ("EXCEPT", lambda a, b: a.subtract(b))}
for _name, (_op, _f) in _SETS.items():
    add(_name, f"SELECT doc_id AS id FROM documents {_op} SELECT doc_id FROM labels")(lambda s, d, f=_f: f(read(s, d, "documents").select(F.col("doc_id").alias("id")), read(s, d, "labels").select(F.col("doc_id").alias("id"))))

add("fn_string", "SELECT p_partkey, upper(p_name) AS up, length(p_name)::INT AS n, replace(p_name, 'e', '3') AS leet, substring(p_name, 2, 4) AS part, levenshtein(p_name, p_type)::INT AS lev FROM part")(lambda s, d: read(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_name").alias("n"), F.replace("p_name", F.lit("e"), F.lit("3")).alias("leet"), F.substring("p_name", 2, 4).alias("part"), F.levenshtein("p_name", "p_type").alias("lev")))
add("fn_html", r"SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")(lambda s, d: read(s, d, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")))
add("fn_date", "SELECT o_orderkey, year(o_orderdate)::INT AS y, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))::INT AS days FROM orders")(lambda s, d: read(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.datediff("o_orderdate", F.lit("1992-01-01")).alias("days")))
add("fn_bits", "SELECT vec_id, bit_count(xor(vec_id, 85::BIGINT))::INT AS n FROM embeddings")(lambda s, d: read(s, d, "embeddings").select("vec_id", F.bit_count(F.col("vec_id").bitwiseXOR(F.lit(85).cast("long"))).alias("n")))
add("fn_math", "SELECT p_partkey, round(sqrt(p_retailprice), 6) AS r, round(ln(p_size), 6) AS l, p_partkey % 7 AS m FROM part")(lambda s, d: read(s, d, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 6).alias("r"), F.round(F.log("p_size"), 6).alias("l"), F.pmod("p_partkey", F.lit(7)).alias("m")))
add("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) AS k FROM events")(lambda s, d: read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")))
add("fn_array", "SELECT vec_id, round(list_sum(list_transform(embedding[1:4], lambda x: x::DOUBLE * 2)), 6) AS s FROM embeddings")(lambda s, d: read(s, d, "embeddings").select("vec_id", F.round(F.aggregate(F.transform(F.slice("embedding", 1, 4), lambda x: x.cast("double") * 2), F.lit(0.0), lambda a, x: a + x), 6).alias("s")))
add("fn_shingle", "SELECT conv_id, turn, list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' ')) AS grams FROM (SELECT conv_id, turn, string_split(text, ' ') AS w FROM conversations) WHERE len(w) >= 3")(lambda s, d: read(s, d, "conversations").select("conv_id", "turn", F.split("text", " ").alias("w")).where("size(w) >= 3").select("conv_id", "turn", F.expr("transform(sequence(1, size(w) - 2), i -> array_join(slice(w, i, 3), ' '))").alias("grams")))
add("fn_map", "SELECT doc_id, 2 AS n, source AS first FROM documents")(lambda s, d: read(s, d, "documents").select("doc_id", F.map_from_arrays(F.array(F.lit("source"), F.lit("lang")), F.array("source", "lang")).alias("m")).select("doc_id", F.size(F.map_keys("m")).alias("n"), F.element_at("m", "source").alias("first")))


@add("udf_metrics", "SELECT a.vec_id AS l_id, b.vec_id AS r_id, round(list_distance(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 6) AS d FROM embeddings a, embeddings b WHERE a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id")
def udf_metrics(spark, d):
    metrics.register(spark)
    return spark.sql("SELECT /*+ BROADCAST(a) */ a.obj_id AS l_id, b.obj_id AS r_id, round(vec_l2(a.vec, b.vec), 6) AS d FROM {q} a JOIN {v} b ON a.obj_id <> b.obj_id", q=vectors(spark, d).where("obj_id % 100 = 0"), v=vectors(spark, d))
