"""A full-text store: positional postings, boolean and phrase search, and BM25 ranking."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def positional_postings(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """obj_id, term, pos of the lower-case runs of letters and digits; null and wordless texts have no rows."""
    words = F.filter(F.split(F.lower(text_col), r"[^\p{L}\p{N}]+"), lambda x: x != "")
    return df.select(F.col(id_col).alias("obj_id"), F.posexplode(words).alias("pos", "term")).select("obj_id", "term", "pos")


@dataclass
class TextStore:
    """Positional postings (obj_id, term, pos); only the postings of the query's terms are read for ids.

    A query's terms are a short list in the plan, never a table. Repeated terms of a
    boolean or ranked query count once; a query without terms finds nothing.
    """

    postings: DataFrame

    @classmethod
    def write(cls, postings: DataFrame, path: str) -> TextStore:
        """Store the postings sorted by term in ranges, so that a term's row groups are all that a search reads."""
        postings.repartitionByRange("term", "obj_id").sortWithinPartitions("term", "obj_id", "pos").write.mode("overwrite").parquet(path)
        return cls(postings.sparkSession.read.parquet(path))

    def _of(self, terms: list[str]) -> DataFrame:
        return self.postings.where(F.col("term").isin(list(terms)))

    def search(self, terms: list[str], mode: str = "and") -> DataFrame:
        """obj_id of the texts with all terms (and), any (or), or all in a row (phrase)."""
        if mode == "phrase":
            return self.phrase(terms)
        hit = self._of(terms).groupBy("obj_id").agg(F.count_distinct("term").alias("n"))
        return hit.where(F.col("n") >= (len(set(terms)) if mode == "and" else 1)).select("obj_id")

    def phrase(self, terms: list[str]) -> DataFrame:
        """Texts in which the terms stand one after another: each posting votes for the places where the phrase would begin."""
        places = F.map_from_arrays(
            F.array([F.lit(t) for t in dict.fromkeys(terms)]),
            F.array([F.array([F.lit(i) for i, u in enumerate(terms) if u == t]) for t in dict.fromkeys(terms)]),
        )
        votes = self._of(terms).select("obj_id", "pos", F.explode(places[F.col("term")]).alias("place")).select("obj_id", (F.col("pos") - F.col("place")).alias("begin"))
        return votes.groupBy("obj_id", "begin").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == len(terms)).select("obj_id").distinct()

    def search_many(self, queries: DataFrame, mode: str = "and") -> DataFrame:
        """query_id, obj_id for a table of queries (query_id, term, place): all words, any, or all in a row (phrase).

        The query table meets the postings in a join on the term; repeated terms count once but in a phrase.
        """
        hit = self.postings.join(queries, "term")
        if mode == "phrase":
            size = queries.groupBy("query_id").agg(F.count(F.lit(1)).alias("size"))
            votes = hit.groupBy("query_id", "obj_id", (F.col("pos") - F.col("place")).alias("begin")).agg(F.count(F.lit(1)).alias("n"))
            return votes.join(size, "query_id").where("n = size").select("query_id", "obj_id").distinct()
        found = hit.groupBy("query_id", "obj_id").agg(F.count_distinct("term").alias("n"))
        if mode == "or":
            return found.select("query_id", "obj_id")
        size = queries.groupBy("query_id").agg(F.count_distinct("term").alias("size"))
        return found.join(size, "query_id").where("n = size").select("query_id", "obj_id")

    def lengths(self) -> DataFrame:
        """obj_id, length of every text with words; store it beside the postings and pass it to the ranked searches."""
        return self.postings.groupBy("obj_id").agg(F.count(F.lit(1)).alias("length"))

    def bm25_many(self, queries: DataFrame, k: int, lengths: DataFrame | None = None, k1: float = 1.2, b: float = 0.75) -> DataFrame:
        """query_id, obj_id, score, rank: the ``k`` texts with the highest BM25 for each query (query_id, term)."""
        lengths = self.lengths() if lengths is None else lengths
        total = lengths.agg(F.count(F.lit(1)).alias("n_docs"), F.avg("length").alias("mean"))
        terms = queries.select("query_id", "term").distinct()
        tf = self.postings.join(terms.select("term").distinct(), "term", "left_semi").groupBy("obj_id", "term").agg(F.count(F.lit(1)).alias("tf"))
        df = tf.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
        rows = tf.join(df, "term").join(lengths, "obj_id").join(F.broadcast(total)).join(terms, "term")
        idf = F.log(1 + (F.col("n_docs") - F.col("df") + 0.5) / (F.col("df") + 0.5))
        gain = F.col("tf") * (k1 + 1) / (F.col("tf") + k1 * (1 - b + b * F.col("length") / F.col("mean")))
        scores = rows.groupBy("query_id", "obj_id").agg(F.sum(idf * gain).alias("score"))
        rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 9)), "obj_id"))
        return scores.withColumn("rank", rank).where(F.col("rank") <= k)

    def bm25(self, terms: list[str], k: int, k1: float = 1.2, b: float = 0.75) -> DataFrame:
        """obj_id, score, rank of the ``k`` texts with the highest BM25; ties by id. Lengths and counts are over all texts with words."""
        lengths = self.postings.groupBy("obj_id").agg(F.count(F.lit(1)).alias("length"))
        total = lengths.agg(F.count(F.lit(1)).alias("n_docs"), F.avg("length").alias("mean"))
        tf = self._of(terms).groupBy("obj_id", "term").agg(F.count(F.lit(1)).alias("tf"))
        df = tf.groupBy("term").agg(F.count(F.lit(1)).alias("df"))  # one row per query term
        rows = tf.join(F.broadcast(df), "term").join(lengths, "obj_id").join(F.broadcast(total))
        idf = F.log(1 + (F.col("n_docs") - F.col("df") + 0.5) / (F.col("df") + 0.5))
        gain = F.col("tf") * (k1 + 1) / (F.col("tf") + k1 * (1 - b + b * F.col("length") / F.col("mean")))
        scores = rows.groupBy("obj_id").agg(F.sum(idf * gain).alias("score"))
        best = scores.orderBy(F.desc(F.round("score", 9)), "obj_id").limit(k)
        return best.withColumn("rank", F.row_number().over(Window.orderBy(F.desc(F.round("score", 9)), "obj_id")))
