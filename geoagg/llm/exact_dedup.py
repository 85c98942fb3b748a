"""Exact deduplication with an extendible-hash index on shared files (native).

Index entries are reduced before anything moves to an owner: within a hash and one of
SALTS parts of the input, equal texts become one entry that carries the bytes, how many
rows it stands for and the best of them. The entries are a shared table. The directory
starts with one bucket and doubles while a bucket holds more distinct hashes than its
capacity; only overfull buckets split, by as many leading bits as it takes, and hashes
that are equal stay in one bucket as a chain. Owner tasks then take the buckets (key
ranges of the hash): a bucket lands in one task, which aggregates along its chains by
the texts themselves, so that rows are only equal if their bytes are. A text that a
third of all rows hold reaches its owner as at most SALTS entries.

Defined results: null text counts as empty; empty and white-only texts form one group;
repeated rows (same doc_id) each get a row; a null id comes before all others, any other
id is valid; an empty table gives an empty result; extra columns are ignored whatever
their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import Scratch, table

WHITE = " \t\n\x0b\f\r"
#: Most counts that one step of the directory gathers, and most buckets it aims at.
COUNTS, BUCKETS = 1 << 18, 1 << 20
#: Parts in which copies of one text are reduced before they meet.
SALTS = 64


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), WHITE, "")


def texts(docs: DataFrame, key: str = "doc_id", text: str = "text", row: str | None = None) -> DataFrame:
    """(doc_id, row, n_code, norm, h) of every row."""
    given = docs.select(F.col(key).cast("long").alias("doc_id"), (F.col(row) if row else F.lit(0)).cast("long").alias("row"), F.length(F.coalesce(F.col(text), F.lit(""))).cast("long").alias("n_code"), normalised(F.col(text)).alias("norm"))
    return given.withColumn("h", F.xxhash64("norm"))


def best_row() -> Column:
    """Greatest for the row that stays: most code points, then the least id (null first), then the least row."""
    return F.struct("n_code", F.col("doc_id").isNull().alias("unnamed"), F.bitwise_not(F.coalesce("doc_id", F.lit(0).cast("long"))).alias("id"), F.bitwise_not("row").alias("row"))


def prefix(h: Column, bits: int) -> Column:
    """So many leading bits of a hash."""
    return F.shiftrightunsigned(h, 64 - bits) if bits else F.lit(0).cast("long")


def directory(index: DataFrame, capacity: int) -> list[tuple[int, int]]:
    """(depth, leading bits) of every bucket: doubling from one bucket, only overfull ones split.

    Each step counts the hashes of overfull buckets by some more bits, until no bucket is
    overfull or its hashes are all equal. At most COUNTS counts are gathered in a step;
    beyond BUCKETS buckets the capacity grows with the index.
    """
    spark = index.sparkSession
    total = index.agg(F.approx_count_distinct("h")).first()[0]
    capacity = max(capacity, 2 * total // BUCKETS, 1)
    done: list[tuple[int, int]] = []
    over, depth = ([0], 0) if total > capacity else ([], 0)
    if not over:
        return [(0, 0)]
    while over:
        more = min(64 - depth, max(1, (COUNTS // len(over)).bit_length() - 1), 12)
        held = index.join(F.broadcast(spark.createDataFrame([(p,) for p in over], "place long")), prefix(F.col("h"), depth) == F.col("place"), "left_semi")
        # A bucket of equal hashes can not be split, so distinct ones are counted.
        found = held.groupBy(prefix(F.col("h"), depth + more).alias("place")).agg(F.approx_count_distinct("h").alias("n")).collect()
        levels = [{r["place"]: r["n"] for r in found}]
        for _ in range(more):
            up: dict[int, int] = {}
            for place, n in levels[-1].items():
                half = place >> 1 if place >= 0 else (place + (1 << 64)) >> 1
                up[half] = up.get(half, 0) + n
            levels.append(up)
        open_ = [(depth, place) for place in over]
        over = []
        while open_:
            level, place = open_.pop()
            n = levels[depth + more - level].get(place, 0)
            if n <= capacity or level == 64:
                done.append((level, place))
            elif level < depth + more:
                open_ += [(level + 1, 2 * place), (level + 1, 2 * place + 1)]
            else:
                over.append(place)
        depth += more
    return done


def with_bucket(entries: DataFrame, buckets: list[tuple[int, int]]) -> DataFrame:
    """entries with the bucket of their hash; a depth of the directory is one small join."""
    spark, names = entries.sparkSession, []
    for depth in sorted({d for d, _ in buckets}):
        first = 1 << (64 - depth) if depth else 0
        rows = [(p, (p * first + (1 << 63)) % (1 << 64) - (1 << 63)) for d, p in buckets if d == depth]
        side = spark.createDataFrame(rows, f"place{depth} long, bucket{depth} long")
        entries = entries.join(F.broadcast(side), prefix(F.col("h"), depth) == F.col(f"place{depth}"), "left").drop(f"place{depth}")
        names.append(f"bucket{depth}")
    return entries.withColumn("bucket", F.coalesce(*names)).drop(*names)


def exact_groups(docs: DataFrame, key: str = "doc_id", text: str = "text", capacity: int = 4096, row: str | None = None) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256, bucket for every row of docs.

    With a column of row numbers, one row of a group is kept also where ids repeat (the
    least row of keep_id), and the column comes along.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "exact")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    given = texts(docs, key, text, row)
    salted = given.withColumn("salt", F.pmod(F.xxhash64("doc_id", "row", "n_code"), F.lit(SALTS)))
    entries = salted.groupBy("h", "salt", "norm").agg(F.max(best_row()).alias("best"), F.count(F.lit(1)).alias("n"))
    entries = scratch.keep(entries.drop("salt"), "entries")
    buckets = directory(entries.select("h"), capacity)
    owned = with_bucket(entries, buckets)
    chains = owned.repartition(parts, "bucket").groupBy("bucket", "h", "norm").agg(F.max("best").alias("best"), F.sum("n").alias("group_size"))
    named = chains.select("bucket", "h", F.octet_length("norm").alias("n_bytes"), F.sha2(F.col("norm").cast("binary"), 256).alias("sha"), "best", "group_size")
    keep_id = F.when(~F.col("best.unnamed"), F.bitwise_not("best.id"))
    groups = scratch.keep(named.select("bucket", "h", "n_bytes", "sha", keep_id.alias("keep_id"), F.bitwise_not("best.row").alias("keep_row"), "group_size"), "groups")
    index = given.select("doc_id", "row", "h", F.octet_length("norm").alias("n_bytes"), F.sha2(F.col("norm").cast("binary"), 256).alias("sha"))
    joined = index.join(groups, ["h", "n_bytes", "sha"])
    chosen = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("row") == F.col("keep_row"))
    return joined.select("doc_id", "keep_id", "group_size", chosen.alias("kept"), F.col("sha").alias("text_sha256"), "bucket", *([F.col("row").alias(row)] if row else []))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents")).drop("bucket")


ORACLE = """
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS n_code,
         translate(coalesce(text, ''), ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), '') AS norm
  FROM documents
), g AS (
  SELECT norm, count(*) AS group_size, arg_min(doc_id, (-n_code, doc_id)) AS keep_id FROM n GROUP BY norm
)
SELECT n.doc_id, g.keep_id, CAST(g.group_size AS BIGINT) AS group_size, n.doc_id = g.keep_id AS kept, sha256(n.norm) AS text_sha256
FROM n JOIN g ON n.norm = g.norm
"""
