"""Sparse local vectors (device, key, v) from the tables.

A row's device is a hash of its own identity (iid) or of its flow (one flow stays on one
device); several tables have devices of their own. Values are final sums per device and
key before anything is scored, because a score is not additive.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.functions.rng import SEED, u52
from geoagg.sources.tables import load_table


def place(n: int, *identity: Column, seed: int = SEED) -> Column:
    return F.floor(u52(seed, "place", *identity) * n).cast("long")


def drop_empty(vectors: DataFrame) -> DataFrame:
    """Zeros, NULLs and NaNs are never scored, kept or sent."""
    return vectors.where(F.col("v").isNotNull() & ~F.isnan("v") & (F.col("v") != 0))


def build_vectors(rows: DataFrame, device: Column, key: Column, measure: Column | None = None, many: bool = False) -> DataFrame:
    """Sums a measure (default: 1 a row) per device and key; "presence" is min(1).

    With many devices a task meets few rows of the same key, so they are dealt by device
    and summed there: the vectors of a device are then in one partition.
    """
    value = [] if measure is None else [measure.cast("double").alias("v")]
    placed = rows.select(device.alias("device"), key.alias("key"), *value)
    return drop_empty((placed.repartition("device") if many else placed).groupBy("device", "key").agg(F.sum("v" if value else F.lit(1.0)).alias("v")))


def presence(vectors: DataFrame) -> DataFrame:
    """1 for each key that a device holds, so that sums count devices."""
    return vectors.select("device", "key", F.lit(1.0).alias("v"))


def words(docs: DataFrame) -> DataFrame:
    """doc_id, pos, word of every ASCII word, in lower case."""
    return docs.select("doc_id", F.posexplode(F.regexp_extract_all("text", F.lit("([A-Za-z]+)"), F.lit(1))).alias("pos", "word")).select("doc_id", "pos", F.lower("word").alias("word"))


def word_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(key, truth): how often each word comes, which is the sum of its token vectors over any devices."""
    return words(load_table(spark, sf_dir, "documents")).groupBy(F.col("word").alias("key")).agg(F.sum(F.lit(1.0)).alias("truth"))


def token_vectors(spark: SparkSession, sf_dir: str, n: int, flow: bool = False, many: bool = False) -> DataFrame:
    w = words(load_table(spark, sf_dir, "documents"))
    identity = (F.col("doc_id"),) if flow else (F.col("doc_id"), F.col("pos"))
    return build_vectors(w, place(n, *identity), F.col("word"), many=many)


def part_vectors(spark: SparkSession, sf_dir: str, n: int, flow: bool = False, measure: str | None = None) -> DataFrame:
    rows = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity")
    identity = ("l_orderkey",) if flow else ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    return build_vectors(rows, place(n, *map(F.col, identity)), F.col("l_partkey"), F.col(measure) if measure else None)


def event_vectors(spark: SparkSession, sf_dir: str, measure: str | None = None) -> DataFrame:
    rows = load_table(spark, sf_dir, "events")
    return build_vectors(rows, F.col("event_type"), F.col("user_id"), F.col(measure) if measure else None)


def account_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build_vectors(load_table(spark, sf_dir, "customer"), F.col("c_nationkey").cast("long"), F.col("c_custkey"), F.col("c_acctbal"))


def revenue_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with supplier, nation and region: a natural tree of devices."""
    revenue = (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue")
    items = load_table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey", "l_quantity", "l_shipdate", revenue)
    supplier = load_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("nation"))
    nation = load_table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("nation"), F.col("n_regionkey").alias("region"))
    return items.join(supplier, "l_suppkey").join(nation, "nation")


def nation_vectors(spark: SparkSession, sf_dir: str, measure: str = "revenue") -> DataFrame:
    return build_vectors(revenue_rows(spark, sf_dir), F.col("nation").cast("long"), F.col("l_partkey"), F.col(measure))


def host_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accesses of each host, by the page's language part of the path as device."""
    url = load_table(spark, sf_dir, "pages").select(F.regexp_extract("url", "://([^/?#]+)", 1).alias("host"), F.regexp_extract("url", "://[^/?#]+/([^/?#]*)", 1).alias("area"))
    return build_vectors(url, F.col("area"), F.col("host"))


def map_vectors(vectors: DataFrame) -> DataFrame:
    """One row a device: key -> v as a map."""
    return vectors.groupBy("device").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("key", "v")))).alias("vector"))


def from_map(maps: DataFrame) -> DataFrame:
    return maps.select("device", F.explode("vector").alias("key", "v"))
