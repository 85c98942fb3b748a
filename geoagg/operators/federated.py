"""Federated rounds: placement, participants, volumes, the first gradient, hashed features.

Participants, batches and samplers have hash streams of their own, so schemes are
compared on equal rounds (see training.py).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.functions.rng import SEED, u52
from geoagg.sources.vectors import words


def place_samples(identity: Column, label: Column, n: int, labels: int, scheme: str = "iid", seed: int = SEED) -> Column:
    """Worker of a sample. Non-iid: workers have a main label in turn, 80 % of it go to them."""
    anywhere = F.floor(u52(seed, "place", identity) * n).cast("long")
    if scheme == "iid":
        return anywhere
    home = (label + labels * F.floor(u52(seed, "home", identity) * (n // labels))).cast("long")
    return F.when(u52(seed, "part", identity) < 0.8, home).otherwise(anywhere)


def choose_participants(spark: SparkSession, n: int, share: float, round_: int, seed: int = SEED) -> DataFrame:
    """The share of workers with the smallest hashes of the round."""
    workers = spark.range(n).withColumnRenamed("id", "device")
    return workers.orderBy(u52(seed, "pick", round_, F.col("device")), "device").limit(max(1, round(n * share)))


def gradient_at_zero(samples: DataFrame, labels: int) -> DataFrame:
    """(device, key, v): mean softmax gradient of each worker at zero weights, in closed form.

    samples: device, label, x (array). There every class has probability 1 / labels.
    """
    rows = samples.select("device", "label", F.posexplode("x").alias("dim", "value"))
    per = rows.withColumn("class", F.explode(F.sequence(F.lit(0), F.lit(labels - 1))))
    part = (F.lit(1.0 / labels) - F.when(F.col("label") == F.col("class"), 1.0).otherwise(0.0)) * F.col("value").cast("double")
    key = F.col("class") * F.lit(1000) + F.col("dim")
    return per.groupBy("device", key.cast("long").alias("key")).agg(F.avg(part).alias("v"))


def data_volumes(samples: DataFrame) -> DataFrame:
    return samples.groupBy("device").agg(F.count(F.lit(1)).cast("double").alias("weight"))


def hashed_words(docs: DataFrame, cells: int) -> DataFrame:
    """doc_id, cells, values: counts of hashed words over the root of all words of a document, as sparse lists."""
    w = words(docs).withColumn("cell", F.pmod(F.xxhash64("word"), F.lit(cells)).cast("int"))
    counts = w.groupBy("doc_id", "cell").agg(F.count(F.lit(1)).alias("n"))
    one = counts.groupBy("doc_id").agg(F.sum("n").alias("total"), F.sort_array(F.collect_list(F.struct("cell", "n"))).alias("x"))
    return one.select("doc_id", F.col("x.cell").alias("cells"), F.transform("x.n", lambda n: n / F.sqrt("total")).alias("values"))
