"""Queries on the full-text store, SQL table and aggregate functions, late rows, and further joins."""

from __future__ import annotations

from pyspark.sql import functions as F

from hdvec.functions import metrics
from hdvec.plans.scratch import scratch_path
from hdvec.sources.textstore import TextStore, positional_postings
from hdvec.streaming import updates
from hdvec.workloads import WORDS, query, read, vectors


def _store(spark, d):
    """(store of the documents, queries: the first three words of every benchmark item)."""
    words = positional_postings(read(spark, d, "benchmark"), "item_id").where("pos < 3")
    return TextStore(positional_postings(read(spark, d, "documents"))), words.select(F.col("obj_id").alias("query_id"), "term", F.col("pos").alias("place"))


_TEXT = f"""q AS (SELECT item_id AS query_id, ({WORDS})[1:3] AS ws FROM benchmark), u AS (SELECT DISTINCT query_id, unnest(ws) AS term FROM q),
d AS (SELECT doc_id AS id, {WORDS} AS ws FROM documents), t AS (SELECT id, unnest(ws) AS term FROM d), dt AS (SELECT DISTINCT id, term FROM t),
h AS (SELECT query_id, id, count(*) AS n FROM dt JOIN u USING (term) GROUP BY ALL)"""


@query(f"WITH {_TEXT}, m AS (SELECT query_id, count(*) AS m FROM u GROUP BY query_id) SELECT query_id, id AS obj_id FROM h JOIN m USING (query_id) WHERE n = m")
def text_and(spark, d):
    store, queries = _store(spark, d)
    return store.search_many(queries, "and")


@query(f"WITH {_TEXT} SELECT query_id, id AS obj_id FROM h")
def text_or(spark, d):
    store, queries = _store(spark, d)
    return store.search_many(queries, "or")


@query(f"WITH {_TEXT} SELECT query_id, id AS obj_id FROM d, q WHERE len(q.ws) > 0 AND contains(' ' || array_to_string(d.ws, ' ') || ' ', ' ' || array_to_string(q.ws, ' ') || ' ')")
def text_phrase(spark, d):
    store, queries = _store(spark, d)
    return store.search_many(queries, "phrase")


@query(f"""WITH {_TEXT}, n AS (SELECT id, len(ws) AS length FROM d WHERE len(ws) > 0), a AS (SELECT count(*) AS docs, avg(length) AS mean FROM n),
f AS (SELECT id, term, count(*) AS tf FROM t SEMI JOIN u USING (term) GROUP BY ALL), df AS (SELECT term, count(*) AS df FROM f GROUP BY term),
s AS (SELECT query_id, id, sum(ln(1 + (docs - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * length / mean))) AS score FROM f JOIN df USING (term) JOIN n USING (id) JOIN u USING (term), a GROUP BY query_id, id),
r AS (SELECT query_id, id, score, CAST(row_number() OVER (PARTITION BY query_id ORDER BY round(score, 9) DESC, id) AS INT) AS rank FROM s) SELECT query_id, id AS obj_id, round(score, 6) AS score, rank FROM r WHERE rank <= 20""")
def text_bm25(spark, d):
    store, queries = _store(spark, d)
    return store.bm25_many(queries, 20).withColumn("score", F.round("score", 6))


@query("SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey")
def jn_theta(spark, d):
    """A non-equi join with a side of fixed size."""
    return read(spark, d, "nation").join(F.broadcast(read(spark, d, "region")), F.expr("n_regionkey < r_regionkey")).select("n_name", "r_name")


@query("SELECT n_name, p.c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_custkey LIMIT 2) p")
def jn_lateral(spark, d):
    sql = "SELECT n_name, c_custkey FROM {nation}, LATERAL (SELECT c_custkey FROM {customer} WHERE c_nationkey = n_nationkey ORDER BY c_custkey LIMIT 2)"
    return spark.sql(sql, nation=read(spark, d, "nation"), customer=read(spark, d, "customer"))


@query("SELECT label, CAST(i - 1 AS INT) AS dim, round(avg(e), 6) AS value FROM (SELECT label, unnest(range(1, 65)) AS i, unnest(CAST(embedding AS DOUBLE[])) AS e FROM embeddings) GROUP BY ALL")
def udaf_vec(spark, d):
    metrics.register_aggregates(spark)
    mean = spark.sql("SELECT label, vec_mean(vec) AS m FROM {v} GROUP BY label", v=read(spark, d, "embeddings").select("label", F.col("embedding").alias("vec")))
    return mean.select("label", F.posexplode("m").alias("dim", "value")).withColumn("value", F.round("value", 6))


@query("""WITH q AS (SELECT CAST(embedding AS DOUBLE[]) AS v FROM embeddings WHERE vec_id = 0),
s AS (SELECT label, vec_id AS obj_id, list_distance(CAST(embedding AS DOUBLE[]), q.v) AS dist FROM embeddings, q WHERE vec_id <> 0)
SELECT CAST(label AS BIGINT) AS part, obj_id, round(dist, 6) AS dist FROM s QUALIFY row_number() OVER (PARTITION BY label ORDER BY dist, obj_id) <= 3""")
def udtf_search(spark, d):
    """The three nearest of each label, through the table function."""
    metrics.register_table_functions(spark)
    base = read(spark, d, "embeddings").where("vec_id <> 0").selectExpr("CAST(label AS LONG) AS part", "vec_id AS obj_id", "CAST(embedding AS ARRAY<DOUBLE>) AS vec")
    base.createOrReplaceTempView("hdvec_udtf_base")
    text = ", ".join(f"{float(x)!r}D" for x in vectors(spark, d).where("obj_id = 0").first()["vec"])
    return spark.sql(f"SELECT part, obj_id, round(dist, 6) AS dist FROM similarity_search(TABLE(hdvec_udtf_base) PARTITION BY (part), array({text}), 3)")


@query("SELECT count(*) AS n, min(len(embedding)) AS lo_dim, max(len(embedding)) AS hi_dim, round(avg(sqrt(list_sum(list_transform(CAST(embedding AS DOUBLE[]), lambda x: x * x)))), 6) AS mean_norm FROM embeddings")
def util_stats(spark, d):
    norm = metrics.l2_norm("vec")
    return vectors(spark, d).agg(F.count(F.lit(1)).alias("n"), F.min(F.size("vec").cast("long")).alias("lo_dim"), F.max(F.size("vec").cast("long")).alias("hi_dim"), F.round(F.avg(norm), 6).alias("mean_norm"))


@query("""WITH m AS (SELECT max(event_id) // 2 AS cut FROM events), h AS (SELECT max(ts) - INTERVAL 1 HOUR AS horizon FROM events, m WHERE event_id > cut)
SELECT count(*) FILTER (event_id > cut OR ts >= horizon) AS on_time, count(*) FILTER (event_id <= cut AND ts < horizon) AS late FROM events, m, h""")
def st_late(spark, d):
    """The later half of the events arrives first, so most of the rest is late."""
    folder, e = scratch_path(spark, "late"), read(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    cut = e.agg(F.max("event_id")).first()[0] // 2
    for half in (f"event_id > {cut}", f"event_id <= {cut}"):
        e.where(half).coalesce(1).write.mode("append").parquet(f"{folder}/in")
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
    on_time, late = updates.split_late(stream, f"{folder}/out", "ts", "1 hour")
    return on_time.agg(F.count(F.lit(1)).alias("on_time")).join(F.broadcast(late.agg(F.count(F.lit(1)).alias("late"))))


@query("SELECT vec_id AS obj_id, len(embedding) AS dim FROM embeddings")
def st_ingest(spark, d):
    """Vectors that arrive as files, checked batch by batch; good rows and rejects go to folders of the batch's number."""
    folder, v = scratch_path(spark, "ingest"), read(spark, d, "embeddings").select("vec_id", "embedding")
    for part in range(3):
        v.where(F.col("vec_id") % 3 == part).coalesce(1).write.mode("append").parquet(f"{folder}/in")
    updates.ingest(spark.readStream.schema(v.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in"), f"{folder}/out", "vec_id", "embedding", 64)
    return spark.read.parquet(f"{folder}/out/good/n=*").select("obj_id", F.size("vec").cast("long").alias("dim"))


@query("SELECT event_type, count(*) AS n, true AS close FROM events WHERE value IS NOT NULL GROUP BY event_type")
def agg_kll(spark, d):
    """Median by a mergeable sketch, within two per cent of ranks."""
    e = read(spark, d, "events").where("value is not null")
    medians = e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(value), 0.5D)").alias("m"))
    ranks = e.join(F.broadcast(medians), "event_type").groupBy("event_type").agg(F.max("n").alias("n"), F.avg((F.col("value") <= F.col("m")).cast("double")).alias("le"), F.avg((F.col("value") < F.col("m")).cast("double")).alias("lt"))
    return ranks.select("event_type", "n", ((F.col("le") >= 0.48) & (F.col("lt") <= 0.52)).alias("close"))


@query("SELECT label, CASE WHEN label < 3 THEN count(*) FILTER (vec_id % 2 = 0) ELSE count(*) END AS n FROM embeddings GROUP BY label")
def sink_dynamic(spark, d):
    """Partitioned sink of which a second write replaces the partitions that it has rows for."""
    path, rows = scratch_path(spark, "sink"), read(spark, d, "embeddings").select("vec_id", "label")
    rows.repartition("label").write.partitionBy("label").parquet(path)
    rows.where("label < 3 and vec_id % 2 = 0").repartition("label").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("label").parquet(path)
    return spark.read.parquet(path).groupBy("label").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT page_id, CAST(strlen(html) AS BIGINT) + 1 AS length FROM pages WHERE html IS NOT NULL")
def src_binary(spark, d):
    """Pages as raw files in a file store, a folder of each page; a written text ends with a line feed."""
    from hdvec.sources.stores import read_files

    folder = scratch_path(spark, "files")
    read(spark, d, "pages").where("html is not null").select("page_id", F.col("html").alias("value")).repartition("page_id").write.partitionBy("page_id").text(folder)
    found = read_files(spark, folder).select(F.regexp_extract("path", "page_id=([0-9]+)", 1).cast("long").alias("page_id"), "length")
    return found.groupBy("page_id").agg(F.sum("length").alias("length"))
