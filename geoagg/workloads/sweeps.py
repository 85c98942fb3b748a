"""Sweeps over placements and tables, budgets by ratio, and statistics of the tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from geoagg.operators import central, metrics, ranked
from geoagg.sources import vectors as V
from geoagg.sources.scratch import written
from geoagg.sources.tables import load_table
from geoagg.workloads import query, rounded, sql
from geoagg.workloads.comparison import errors_by_scheme, greedy_sql, iceberg_sql, topk_sql, uniform_sql
from geoagg.workloads.core import N, PK, PN

SAMPLED = ("rfs", "rfs_os", "topk", "iceberg", "magnitude", "uniform")


def sampled_sql(k: int) -> tuple[str, ...]:
    """Estimates a(scheme, key, est) of the samplers and errors x(scheme, key, truth, err)."""
    return (
        sql.rfs(k), sql.comb(), topk_sql(k), iceberg_sql(k), greedy_sql(k), uniform_sql(k), "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)",
        """a AS (SELECT 'rfs' AS scheme, key, est FROM g UNION ALL SELECT 'rfs_os', key, est_clean FROM o
  UNION ALL SELECT 'topk', key, sum(est) FROM tk GROUP BY key UNION ALL SELECT 'iceberg', key, sum(est) FROM ib GROUP BY key
  UNION ALL SELECT 'magnitude', key, sum(est) FROM gr GROUP BY key UNION ALL SELECT 'uniform', key, sum(est) FROM un GROUP BY key)""",
        "n AS (SELECT DISTINCT scheme FROM a)",
        "x AS (SELECT n.scheme, t.key, truth, coalesce(est, 0) AS est, coalesce(est, 0) - truth AS err FROM n CROSS JOIN t LEFT JOIN a ON a.scheme = n.scheme AND a.key = t.key)",
    )


def report(x: DataFrame) -> DataFrame:
    one = x.groupBy("scheme").agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("rmse"), F.avg(F.abs("err")).alias("mae"))
    return rounded(one, 4, "rmse", "mae")


_REPORT = "SELECT scheme, round(sqrt(avg(err * err)), 4) AS rmse, round(avg(abs(err)), 4) AS mae FROM x GROUP BY scheme"

for _flow in (False, True):
    _at = "flow" if _flow else "iid"

    @query(sql.with_(sql.parts(PN, _flow), *sampled_sql(PK)) + _REPORT, name=f"sweep_partkey_{_at}")
    def _parts(spark: SparkSession, d: str, flow: bool = _flow) -> DataFrame:
        return report(errors_by_scheme(written(V.part_vectors(spark, d, PN, flow=flow), "vectors"), PK, SAMPLED))


@query(sql.with_(sql.tokens(N, True), *sampled_sql(100), "tt AS (SELECT key FROM t ORDER BY truth DESC, key LIMIT 100)", "ra AS (SELECT scheme, key FROM (SELECT *, row_number() OVER (PARTITION BY scheme ORDER BY est DESC, key) AS rn FROM a) WHERE rn <= 100)") + "SELECT scheme, count(*) / 100.0 AS precision FROM ra SEMI JOIN tt USING (key) GROUP BY scheme")
def sweep_topk_precision_flow(spark: SparkSession, d: str) -> DataFrame:
    v = written(V.token_vectors(spark, d, N, flow=True), "vectors")
    top = central.state_topk(central.exact_aggregate(v), 100).select("key")
    rn = F.row_number().over(W.partitionBy("scheme").orderBy(F.col("est").desc(), "key"))
    mine = errors_by_scheme(v, 100, SAMPLED).where("est <> 0").withColumn("rn", rn).where("rn <= 100")
    return mine.join(F.broadcast(top), "key", "left_semi").groupBy("scheme").agg((F.count(F.lit(1)) / 100).alias("precision"))


_RATIO = 20


@query(sql.with_(sql.tokens(N), f"b AS (SELECT device, CAST(greatest(1, floor(count(*) / {_RATIO})) AS BIGINT) AS k FROM v GROUP BY device)", sql.rfs("b")) + "SELECT device, k, count(*) AS sent FROM e GROUP BY 1, 2")
def sweep_budget_by_ratio(spark: SparkSession, d: str) -> DataFrame:
    """Budgets from a compression ratio; every device sends exactly its own."""
    v = V.token_vectors(spark, d, N)
    e = ranked.ranked_fixed_size(v, metrics.budget_for_ratio(v, _RATIO))
    return e.groupBy("device", "k").agg(F.count(F.lit(1)).alias("sent"))


@query("SELECT event_type, count(*) AS n, count(DISTINCT user_id) AS users, round(stddev(value), 6) AS sd, round(corr(value, user_id), 6) AS corr, round(median(value), 4) AS median, CAST(count_if(value > 100) AS BIGINT) AS large, bool_and(value > 0) AS positive FROM events GROUP BY event_type HAVING count(*) > 10")
def rel_statistics(spark: SparkSession, d: str) -> DataFrame:
    e = load_table(spark, d, "events").groupBy("event_type")
    out = e.agg(
        F.count(F.lit(1)).alias("n"), F.count_distinct("user_id").alias("users"), F.round(F.stddev("value"), 6).alias("sd"), F.round(F.corr("value", "user_id"), 6).alias("corr"),
        F.round(F.median("value"), 4).alias("median"), F.count_if(F.col("value") > 100).alias("large"), F.bool_and(F.col("value") > 0).alias("positive"),
    )
    return out.where("n > 10")


@query()
def rel_approximate_aggregates(spark: SparkSession, d: str) -> DataFrame:
    """Built-in sketches over the events, as a control."""
    return load_table(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", [0.5, 0.99], 1000).alias("quantiles"))


@query("SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.event_type <> a.event_type AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR GROUP BY a.event_id")
def rel_interval_self_join(spark: SparkSession, d: str) -> DataFrame:
    """Events of the same user within two hours: an equi join on user and two-hour bins, then the exact bounds."""
    e = load_table(spark, d, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts")).withColumn("bin", F.floor(F.unix_timestamp("ts") / 7200))
    a = e.withColumn("bin", F.explode(F.array("bin", F.col("bin") + 1))).alias("a")
    b = e.alias("b")
    met = a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.bin") == F.col("b.bin")))
    met = met.where((F.col("b.event_type") != F.col("a.event_type")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 2 HOURS")))
    return met.groupBy(F.col("a.event_id").alias("event_id")).agg(F.count(F.lit(1)).alias("n"))
