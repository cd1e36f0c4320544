"""Stores that share object ids, a catalog of attributes, and ingestion into them."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def ingest_vectors(df: DataFrame, id_col: str, vec_col: str, dim: int, unit: bool = False) -> tuple[DataFrame, DataFrame]:
    """(obj_id, vec of good rows; obj_id, reason of rejected rows).

    Rejected: null id or vector, wrong length, NaN or infinity, and a zero vector where ``unit``
    vectors are made. Of rows that repeat an id, one stays (the smallest vector).
    """
    v = F.col("vec")
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    reason = (
        F.when(F.col("obj_id").isNull(), "null id").when(v.isNull(), "null vector").when(F.size(v) != dim, "wrong length").when(bad, "not finite")
    )
    if unit:
        reason = reason.when(F.forall(v, lambda x: x == 0), "zero vector")
    rows = df.select(F.col(id_col).cast("long").alias("obj_id"), F.col(vec_col).cast("array<double>").alias("vec")).withColumn("reason", reason)
    good = rows.where("reason is null").groupBy("obj_id").agg(F.min("vec").alias("vec"))
    if unit:
        from hdvec.functions.metrics import normalise

        good = normalise(good)
    return good, rows.where("reason is not null").select("obj_id", "reason")


def vectors_from_text(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """obj_id, vec from vectors written as JSON arrays; unreadable text gives a null vector."""
    return df.select(F.col(id_col).alias("obj_id"), F.from_json(text_col, "array<double>").alias("vec"))


@dataclass
class Store:
    """A stored table with the kind of access it gives: relational, text, vector or file."""

    kind: str
    path: str
    fmt: str = "parquet"
    options: dict[str, str] = field(default_factory=dict)

    def read(self, spark: SparkSession) -> DataFrame:
        """The stored table; of a JDBC store, ``path`` is the URL and ``options`` name the table, so filters reach the database."""
        reader = spark.read.format(self.fmt).options(**self.options)
        return reader.option("url", self.path).load() if self.fmt == "jdbc" else reader.load(self.path)


@dataclass
class Catalog:
    """Which store holds which attribute; saved as JSON text through Spark."""

    stores: dict[str, Store] = field(default_factory=dict)
    attributes: dict[str, str] = field(default_factory=dict)

    def add(self, name: str, store: Store, columns: list[str]) -> None:
        taken = [c for c in columns if self.attributes.get(c, name) != name]
        if taken:
            raise ValueError(f"attributes {taken} are held by another store")
        self.stores[name] = store
        self.attributes.update({c: name for c in columns})

    def resolve(self, attribute: str) -> Store:
        return self.stores[self.attributes[attribute]]

    def save(self, spark: SparkSession, path: str) -> None:
        text = json.dumps({"stores": {k: vars(s) for k, s in self.stores.items()}, "attributes": self.attributes})
        spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Catalog:
        found = json.loads(spark.read.text(path).first()[0])
        return cls({k: Store(**s) for k, s in found["stores"].items()}, found["attributes"])


def ingest_metadata(df: DataFrame, id_col: str, catalog: Catalog, folder: str, name: str) -> None:
    """Split a table by column type: strings of over 100 characters on average to a text store, binaries to a file store, the rest relational."""
    df = df.withColumnRenamed(id_col, "obj_id")
    kinds: dict[str, list[str]] = {"relational": [], "text": [], "file": []}
    texts = [f.name for f in df.schema if f.dataType.typeName() == "string"]
    mean = df.agg(*[F.avg(F.length(c)).alias(c) for c in texts]).first().asDict() if texts else {}
    for f in df.schema:
        if f.name != "obj_id":
            kind = "file" if f.dataType.typeName() == "binary" else "text" if (mean.get(f.name) or 0) > 100 else "relational"
            kinds[kind].append(f.name)
    for kind, columns in kinds.items():
        if columns:
            path = f"{folder}/{name}_{kind}"
            df.select("obj_id", *columns).write.mode("overwrite").parquet(path)
            catalog.add(f"{name}_{kind}", Store(kind, path), columns)


def read_files(spark: SparkSession, folder: str) -> DataFrame:
    """path, modificationTime, length, content of raw files."""
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(folder)
