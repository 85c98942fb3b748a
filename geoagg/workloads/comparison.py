"""Baselines, measures and theory queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.functions.scores import inclusion
from geoagg.operators import baselines, central, metrics, poisson, ranked, theory
from geoagg.plans.schemes import SCHEMES, estimates
from geoagg.sources import vectors as V
from geoagg.sources.scratch import written
from geoagg.sources.tables import vector_from_list
from geoagg.workloads import query, rounded, sql
from geoagg.workloads.core import EXAMPLE, K, N, PN

SCORE = "'score'"
U = sql.u(SCORE, "device", "key")


def truth_and_sum(entries: str, keys: str = "v") -> str:
    """Truth t(key, truth) and estimates s(key, est) of entries."""
    return f"t AS (SELECT key, sum(v) AS truth FROM {keys} GROUP BY key), s AS (SELECT key, sum(est) AS est FROM {entries} GROUP BY key)"


# --- entries of the baselines, as SQL over v -------------------------------------------


def topk_sql(k: int, v: str = "v", x: str = "") -> str:
    return f"tk{x} AS (SELECT device, key, v, v AS est FROM (SELECT *, row_number() OVER (PARTITION BY device ORDER BY abs(v) DESC, key) AS rn FROM {v}) WHERE rn <= {k})"


def iceberg_sql(k: int, v: str = "v", x: str = "", salt: str = SCORE) -> str:
    return f"ib{x} AS (SELECT device, key, v, v / p AS est FROM (SELECT *, least(1.0, {k} * abs(v) / sum(abs(v)) OVER (PARTITION BY device)) AS p FROM {v}) WHERE {sql.u(salt, 'device', 'key')} < p)"


def uniform_sql(k: int, v: str = "v") -> str:
    return f"un AS (SELECT device, key, v, v / p AS est FROM (SELECT *, least(1.0, {k}.0 / count(*) OVER (PARTITION BY device)) AS p FROM {v}) WHERE {U} < p)"


def greedy_sql(k: int, v: str = "v", rounds: int = 4) -> str:
    out = [f"gr0 AS (SELECT *, least(1.0, {k} * abs(v) / sum(abs(v)) OVER (PARTITION BY device)) AS p FROM {v})"]
    for i in range(rounds):
        out.append(
            f"gr{i + 1} AS (SELECT device, key, v, CASE WHEN p < 1 THEN least(1.0, p * greatest(1.0, CASE WHEN loose = 0 THEN 0 ELSE ({k} - f) / loose END)) ELSE p END AS p FROM "
            f"(SELECT *, sum(CASE WHEN p >= 1 THEN 1 ELSE 0 END) OVER (PARTITION BY device) AS f, sum(CASE WHEN p < 1 THEN p ELSE 0 END) OVER (PARTITION BY device) AS loose FROM gr{i}))"
        )
    return ", ".join(out) + f", gr AS (SELECT device, key, v, p, v / p AS est FROM gr{rounds} WHERE {U} < p)"


def sorted_sql(k: int, v: str = "v", x: str = "") -> str:
    return f"""so0{x} AS (SELECT *, row_number() OVER w AS rn, sum(abs(v)) OVER (PARTITION BY device ORDER BY abs(v) DESC, key ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS tail FROM {v} WINDOW w AS (PARTITION BY device ORDER BY abs(v) DESC, key)),
so1{x} AS (SELECT *, min(CASE WHEN abs(v) * ({k} - rn + 1) <= tail AND rn <= {k} THEN rn END) OVER (PARTITION BY device) AS s FROM so0{x}),
so2{x} AS (SELECT *, max(CASE WHEN rn = s THEN tail END) OVER (PARTITION BY device) AS rest FROM so1{x}),
so3{x} AS (SELECT device, key, v, CASE WHEN s IS NULL OR rn < s THEN 1.0 ELSE least(1.0, ({k} - s + 1) * abs(v) / rest) END AS p FROM so2{x}),
so{x} AS (SELECT device, key, v, p, v / p AS est FROM so3{x} WHERE {U} < p)"""


def sketch_sql(width: int, v: str = "v", rows: int = 3) -> str:
    b, s = sql.h("'bkt'", "n", "key") + f" % {width}", f"CASE WHEN {sql.u(chr(39) + 'sgn' + chr(39), 'n', 'key')} < 0.5 THEN 1.0 ELSE -1.0 END"
    return f"""cs AS (SELECT n AS "row", {b} AS bucket, sum({s} * v) AS cell, sum(v) AS plain FROM {v}, range({rows}) t(n) GROUP BY 1, 2),
ck AS (SELECT key, {s} * coalesce(cell, 0) AS one, coalesce(plain, 0) AS low FROM (SELECT DISTINCT key FROM {v}), range({rows}) t(n) LEFT JOIN cs ON cs."row" = n AND cs.bucket = {b}),
ce AS (SELECT key, median(one) AS est, min(low) AS est_min FROM ck GROUP BY key)"""


def entries(e: DataFrame, digits: int = 4) -> DataFrame:
    return rounded(e.select("device", "key", "est"), digits, "est")


ENTRIES = "SELECT device, key, round(est, 4) AS est FROM "


@query(sql.with_(sql.tokens(N), topk_sql(K)) + ENTRIES + "tk")
def baseline_topk_tokens(spark: SparkSession, d: str) -> DataFrame:
    return entries(baselines.topk_encode(V.token_vectors(spark, d, N), K))


@query(sql.with_(sql.tokens(N), iceberg_sql(K)) + ENTRIES + "ib")
def baseline_iceberg_tokens(spark: SparkSession, d: str) -> DataFrame:
    return entries(baselines.iceberg_encode(V.token_vectors(spark, d, N), K))


@query(sql.with_(sql.tokens(N), sorted_sql(K)) + ENTRIES + "so")
def baseline_iceberg_calibrated(spark: SparkSession, d: str) -> DataFrame:
    return entries(baselines.iceberg_encode(V.token_vectors(spark, d, N), K, calibrate=True))


@query(sql.with_(sql.tokens(N), greedy_sql(K)) + ENTRIES + "gr")
def baseline_magnitude_greedy(spark: SparkSession, d: str) -> DataFrame:
    return entries(baselines.magnitude_poisson(V.token_vectors(spark, d, N), K))


@query(sql.with_(sql.tokens(N), sorted_sql(K)) + "SELECT device, key, round(p, 6) AS p FROM so3")
def baseline_magnitude_sorted(spark: SparkSession, d: str) -> DataFrame:
    return rounded(baselines.magnitude_sorted(V.token_vectors(spark, d, N), K).select("device", "key", "p"), 6, "p")


@query(sql.with_(sql.tokens(N), uniform_sql(K)) + ENTRIES + "un")
def baseline_uniform(spark: SparkSession, d: str) -> DataFrame:
    return entries(baselines.uniform_encode(V.token_vectors(spark, d, N), K))


W = metrics.sketch_width(K)


@query(sql.with_(sql.tokens(N), sketch_sql(W)) + 'SELECT CAST("row" AS INTEGER) AS "row", bucket, cell FROM cs')
def baseline_count_sketch_cells(spark: SparkSession, d: str) -> DataFrame:
    return baselines.count_sketch_encode(V.token_vectors(spark, d, N), W)


@query(sql.with_(sql.tokens(N), sketch_sql(W)) + "SELECT key, est FROM ce")
def baseline_count_sketch_estimate(spark: SparkSession, d: str) -> DataFrame:
    v = V.token_vectors(spark, d, N)
    return baselines.count_sketch_estimate(baselines.count_sketch_encode(v, W), v, W)


@query(sql.with_(sql.tokens(N), sketch_sql(W)) + "SELECT key, est_min AS est FROM ce")
def baseline_count_min(spark: SparkSession, d: str) -> DataFrame:
    v = V.token_vectors(spark, d, N)
    return baselines.count_min_estimate(baselines.count_min_encode(v, W), v, W)


@query()
def baseline_spark_heavy_hitters(spark: SparkSession, d: str) -> DataFrame:
    from geoagg.sources.tables import load_table

    return baselines.spark_topk_control(V.words(load_table(spark, d, "documents")).select(F.col("word").alias("key")), 100)


# --- measures -------------------------------------------------------------------------

NAMES = ("rfs", "rfs_os", "topk", "iceberg", "magnitude", "uniform", "count_sketch")
_ALL = (
    sql.rfs(K), sql.comb(), topk_sql(K), iceberg_sql(K), greedy_sql(K), uniform_sql(K), sketch_sql(W),
    "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)",
    """a AS (SELECT 'rfs' AS scheme, key, est FROM g UNION ALL SELECT 'rfs_os', key, est_clean FROM o
  UNION ALL SELECT 'topk', key, sum(est) FROM tk GROUP BY key UNION ALL SELECT 'iceberg', key, sum(est) FROM ib GROUP BY key
  UNION ALL SELECT 'magnitude', key, sum(est) FROM gr GROUP BY key UNION ALL SELECT 'uniform', key, sum(est) FROM un GROUP BY key
  UNION ALL SELECT 'count_sketch', key, est FROM ce)""",
    "n AS (SELECT DISTINCT scheme FROM a)",
    "x AS (SELECT n.scheme, t.key, truth, coalesce(est, 0) AS est, coalesce(est, 0) - truth AS err FROM n CROSS JOIN t LEFT JOIN a ON a.scheme = n.scheme AND a.key = t.key)",
)
_REPORT = "SELECT scheme, round(sqrt(avg(err * err)), 4) AS rmse, round(avg(abs(err)), 4) AS mae FROM x GROUP BY scheme"


def by_scheme(v: DataFrame, k: int, names: tuple[str, ...] = NAMES) -> DataFrame:
    """(scheme, key, est) of every scheme."""
    out = None
    for name in names:
        one = estimates(name, v, k).select(F.lit(name).alias("scheme"), "key", "est")
        out = one if out is None else out.unionByName(one)
    return out


def errors_by_scheme(v: DataFrame, k: int, names: tuple[str, ...] = NAMES) -> DataFrame:
    """(scheme, key, truth, est, err); keys that a scheme did not estimate count as 0."""
    truth = central.exact_aggregate(v).select("key", F.col("est").alias("truth"))
    all_ = truth.crossJoin(F.broadcast(v.sparkSession.createDataFrame([(n,) for n in names], "scheme string")))
    met = all_.join(by_scheme(v, k, names), ["scheme", "key"], "left")
    return met.select("scheme", "key", "truth", F.coalesce("est", F.lit(0.0)).alias("est")).withColumn("err", F.col("est") - F.col("truth"))


def report(x: DataFrame) -> DataFrame:
    one = x.groupBy("scheme").agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("rmse"), F.avg(F.abs("err")).alias("mae"))
    return rounded(one, 4, "rmse", "mae")


for _flow in (False, True):

    @query(sql.with_(sql.tokens(N, _flow), *_ALL) + _REPORT, name="metric_rmse_mae_" + ("flow" if _flow else "by_scheme"))
    def _rmse(spark: SparkSession, d: str, flow: bool = _flow) -> DataFrame:
        v = written(V.token_vectors(spark, d, N, flow=flow), "vectors")
        return report(errors_by_scheme(v, K))


@query(sql.with_(sql.tokens(N), *_ALL, "tt AS (SELECT key FROM t ORDER BY truth DESC, key LIMIT 100)", "ra AS (SELECT scheme, key FROM (SELECT *, row_number() OVER (PARTITION BY scheme ORDER BY est DESC, key) AS rn FROM a) WHERE rn <= 100)") + "SELECT scheme, count(*) / 100.0 AS precision FROM ra SEMI JOIN tt USING (key) GROUP BY scheme")
def metric_topk_precision(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.sql import Window

    v = written(V.token_vectors(spark, d, N), "vectors")
    top = central.state_topk(central.exact_aggregate(v), 100).select("key")
    rn = F.row_number().over(Window.partitionBy("scheme").orderBy(F.col("est").desc(), "key"))
    mine = by_scheme(v, K).withColumn("rn", rn).where("rn <= 100")
    return mine.join(F.broadcast(top), "key", "left_semi").groupBy("scheme").agg((F.count(F.lit(1)) / 100).alias("precision"))


@query(sql.with_(sql.tokens(N), *_ALL, "tt AS (SELECT key FROM t ORDER BY truth DESC, key LIMIT 100)") + "SELECT scheme, round(avg(abs(err)), 4) AS topk_mae FROM x SEMI JOIN tt USING (key) GROUP BY scheme")
def metric_topk_mae(spark: SparkSession, d: str) -> DataFrame:
    v = written(V.token_vectors(spark, d, N), "vectors")
    top = central.state_topk(central.exact_aggregate(v), 100).select("key")
    x = errors_by_scheme(v, K).join(F.broadcast(top), "key", "left_semi")
    return x.groupBy("scheme").agg(F.round(F.avg(F.abs("err")), 4).alias("topk_mae"))


@query(
    sql.with_(sql.tokens(N), sql.rfs(K), topk_sql(K), iceberg_sql(K), uniform_sql(K), "z AS (SELECT 'rfs' AS scheme, device FROM e UNION ALL SELECT 'topk', device FROM tk UNION ALL SELECT 'iceberg', device FROM ib UNION ALL SELECT 'uniform', device FROM un)", "y AS (SELECT scheme, device, count(*) AS sent FROM z GROUP BY 1, 2)")
    + "SELECT scheme, CAST(sum(sent) AS BIGINT) AS sent, CAST(max(sent) AS BIGINT) AS max_sent, CAST(sum(sent * 16 + 16) AS BIGINT) AS bytes FROM y GROUP BY scheme"
)
def metric_cost_by_scheme(spark: SparkSession, d: str) -> DataFrame:
    v = written(V.token_vectors(spark, d, N), "vectors")
    out = None
    for name in ("rfs", "topk", "iceberg", "uniform"):
        one = metrics.wire_bytes(SCHEMES[name](v, K)).agg(F.sum("sent").alias("sent"), F.max("sent").alias("max_sent"), F.sum("bytes").alias("bytes")).select(F.lit(name).alias("scheme"), "sent", "max_sent", "bytes")
        out = one if out is None else out.union(one)
    return out


THRESHOLDS = [5, 10, 30, 50, 100, 200, 500, 1e18]


@query(
    sql.with_(sql.tokens(N), sql.rfs(36), sql.comb(), "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)", f"z(threshold) AS (VALUES {', '.join(f'(CAST({x} AS DOUBLE))' for x in THRESHOLDS)})")
    + "SELECT threshold, round(sqrt(avg(err * err)), 4) AS rmse, round(avg(abs(err)), 4) AS mae, CAST(sum(CASE WHEN degree > threshold THEN 1 ELSE 0 END) AS BIGINT) AS outliers FROM (SELECT threshold, degree, CASE WHEN coalesce(degree, 0) > threshold THEN 0 ELSE coalesce(est, 0) END - truth AS err FROM t LEFT JOIN d USING (key), z) GROUP BY threshold"
)
def outlier_threshold_sweep(spark: SparkSession, d: str) -> DataFrame:
    v = written(V.token_vectors(spark, d, N), "vectors")
    e = ranked.ranked_fixed_size(v, 36)
    return rounded(metrics.threshold_sweep(central.exact_aggregate(v), central.with_degree(central.combine(e, ranked.headers(e))), THRESHOLDS), 4, "rmse", "mae")


# --- replication: many seeds in one job -----------------------------------------------

SEEDS = 200
_EVENTS = sql.events()
_REPS = (
    _EVENTS,
    f"s AS (SELECT t.i AS seed, device, key, v, (1 / {sql.u(SCORE, 'device', 'key', seed='t.i')} - 1) * v * v AS score FROM v, range({SEEDS}) t(i))",
    "r AS (SELECT *, row_number() OVER (PARTITION BY seed, device ORDER BY score DESC, key) AS rn FROM s)",
    "c AS (SELECT seed, device, coalesce(max(CASE WHEN rn = 31 THEN score END), 0) AS c FROM r GROUP BY 1, 2)",
    "e AS (SELECT r.seed, key, sum(v + c / v) AS est FROM r JOIN c ON r.seed = c.seed AND r.device = c.device WHERE rn <= 30 GROUP BY 1, 2)",
    "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)",
)


def repeated_sums(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    v = written(V.event_vectors(spark, d), "vectors")
    r = theory.replicates(v, 30, SEEDS)
    return r.groupBy("seed", "key").agg(F.sum("est").alias("est")), central.exact_aggregate(v)


@query(sql.with_(*_REPS) + f"SELECT t.key, round(coalesce(sum(est), 0) / {SEEDS} - truth, 4) + 0.0 AS bias FROM t LEFT JOIN e ON t.key = e.key GROUP BY t.key, truth")
def metric_replicate_bias(spark: SparkSession, d: str) -> DataFrame:
    est, truth = repeated_sums(spark, d)
    return rounded(metrics.bias(est, truth, SEEDS), 4, "bias")


@query(sql.with_(*_REPS) + f"SELECT t.key, round((coalesce(sum((est - truth) * (est - truth)), 0) + ({SEEDS} - count(est)) * truth * truth) / {SEEDS}, 3) AS variance FROM t LEFT JOIN e ON t.key = e.key GROUP BY t.key, truth")
def metric_replicate_variance(spark: SparkSession, d: str) -> DataFrame:
    est, truth = repeated_sums(spark, d)
    return rounded(metrics.empirical_variance(est, truth, SEEDS), 3, "variance")


SIZES = (10, 20, 40, 80)


def growth_sql() -> str:
    blocks, parts = [], []
    for n in SIZES:
        blocks += [f"v{n} AS (SELECT d AS device, key, v FROM (SELECT l_partkey AS key, CAST(count(*) AS DOUBLE) AS v FROM lineitem GROUP BY 1), range({n}) t(d))", sql.rfs(25, f"v{n}", x=str(n)), topk_sql(25, f"v{n}", str(n))]
        for scheme, e in (("rfs", f"e{n}"), ("topk", f"tk{n}")):
            parts.append(f"SELECT '{scheme}' AS scheme, {n} AS n, sqrt(avg((coalesce(est, 0) - truth) * (coalesce(est, 0) - truth))) AS rmse FROM (SELECT key, sum(v) AS truth FROM v{n} GROUP BY key) LEFT JOIN (SELECT key, sum(est) AS est FROM {e} GROUP BY key) USING (key)")
    return sql.with_(*blocks) + "SELECT scheme, round(regr_slope(ln(rmse), ln(n)), 5) AS exponent FROM (" + " UNION ALL ".join(parts) + ") GROUP BY scheme"


def growth(spark: SparkSession, base: DataFrame) -> DataFrame:
    """Error against devices that all hold the vector base (key, v)."""
    out = None
    for n in SIZES:
        v = base.crossJoin(F.broadcast(spark.range(n).withColumnRenamed("id", "device"))).select("device", "key", "v")
        x = errors_by_scheme(v, 25, ("rfs", "topk"))
        one = x.groupBy("scheme").agg(F.sqrt(F.avg(F.col("err") * F.col("err"))).alias("rmse")).withColumn("n", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return rounded(metrics.growth_exponent(out), 5, "exponent")


@query(growth_sql())
def metric_growth_exponent(spark: SparkSession, d: str) -> DataFrame:
    """Error against devices that hold the same vector, over all part keys: near 1/2 unbiased, 1 biased."""
    return growth(spark, written(V.part_vectors(spark, d, 1).select("key", "v"), "vectors"))


def cube_sql() -> str:
    blocks = [sql.parts(PN, name="v1"), sql.parts(PN, flow=True, name="v2")]
    parts = []
    for x, place in (("1", "iid"), ("2", "flow")):
        for k in (20, 50):
            y = f"{x}{k}"
            blocks += [sql.rfs(k, f"v{x}", x=y), topk_sql(k, f"v{x}", y)]
            for scheme, e in (("rfs", f"e{y}"), ("topk", f"tk{y}")):
                parts.append(f"SELECT '{place}' AS placement, '{scheme}' AS scheme, {k} AS k, abs(coalesce(est, 0) - truth) AS err FROM (SELECT key, sum(v) AS truth FROM v{x} GROUP BY key) LEFT JOIN (SELECT key, sum(est) AS est FROM {e} GROUP BY key) USING (key)")
    return sql.with_(*blocks) + "SELECT placement, scheme, CAST(k AS INTEGER) AS k, round(avg(err), 4) AS mae FROM (" + " UNION ALL ".join(parts) + ") GROUP BY CUBE (placement, scheme, k)"


def cube_rows(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for place, flow in (("iid", False), ("flow", True)):
        v = written(V.part_vectors(spark, d, PN, flow=flow), "vectors")
        for k in (20, 50):
            one = errors_by_scheme(v, k, ("rfs", "topk")).select(F.lit(place).alias("placement"), "scheme", F.lit(k).alias("k"), F.abs("err").alias("err"))
            out = one if out is None else out.union(one)
    return out


@query(cube_sql())
def metric_cube_report(spark: SparkSession, d: str) -> DataFrame:
    return cube_rows(spark, d).cube("placement", "scheme", "k").agg(F.round(F.avg("err"), 4).alias("mae"))


@query(sql.with_(sql.tokens(N)) + "SELECT count(*) AS devices, round(avg(n), 4) AS keys_per_device FROM (SELECT device, count(*) AS n FROM v GROUP BY device)")
def metric_placement_profile(spark: SparkSession, d: str) -> DataFrame:
    return rounded(metrics.placement_profile(V.token_vectors(spark, d, N)), 4, "keys_per_device")


# --- theory ---------------------------------------------------------------------------


@query("SELECT CAST(k AS INTEGER) AS k, (200 - k) / k AS evp, (200 - k) / (k - 1) AS rfs, 200 / (k - 1) AS pareto_mean FROM (VALUES (5.0::DOUBLE), (20.0), (100.0)) t(k)")
def theory_equal_values(spark: SparkSession, d: str) -> DataFrame:  # noqa: ARG001
    rows = [(k, *theory.equal_values_variance(200, k), theory.pareto_order_mean(200, k)) for k in (5, 20, 100)]
    return spark.createDataFrame(rows, "k int, evp double, rfs double, pareto_mean double")


@query("SELECT rho, round(1 - (a * (a - 1 - ln(a))) / ((a - 1) * (a - 1)), 6) AS p FROM (SELECT rho, rho * rho AS a FROM (VALUES (1.5::DOUBLE), (2.0), (4.0), (10.0)) t(rho))")
def theory_inversion_probability(spark: SparkSession, d: str) -> DataFrame:  # noqa: ARG001
    return spark.createDataFrame([(r, round(theory.inversion_probability(r), 6)) for r in (1.5, 2.0, 4.0, 10.0)], "rho double, p double")


_EXV = "v AS (SELECT * FROM (VALUES " + ", ".join(f"(0, '{k}', CAST({v} AS DOUBLE))" for _, k, v in EXAMPLE) + ") x(device, key, v))"


@query(
    sql.with_(_EXV, sql.bisect(3), sorted_sql(3), "p AS (SELECT 'evp' AS scheme, v, v * v / (v * v + c) AS p FROM v JOIN cc USING (device) UNION ALL SELECT 'magnitude', v, p FROM so3 UNION ALL SELECT 'uniform', v, 0.5 FROM v)")
    + "SELECT scheme, round(max((1 / p - 1) * v * v), 5) AS max_variance, round(sum((1 / p - 1) * v * v), 5) AS sum_variance, round(sum(p), 5) AS size FROM p GROUP BY scheme"
)
def theory_max_variance_compare(spark: SparkSession, d: str) -> DataFrame:  # noqa: ARG001
    v = vector_from_list(spark, EXAMPLE)
    evp = poisson.with_probability(v, poisson.solve_c(v, 3)).select(F.lit("evp").alias("scheme"), "v", inclusion(F.col("v"), F.col("c")).alias("p"))
    magnitude = baselines.magnitude_sorted(v, 3).select(F.lit("magnitude"), "v", "p")
    return rounded(theory.poisson_variances(evp.union(magnitude).union(v.select(F.lit("uniform"), "v", F.lit(0.5)))), 5, "max_variance", "sum_variance", "size")
