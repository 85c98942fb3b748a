"""The experiments: error against compression ratio, trees, sample sizes, variances."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.operators import baselines, central, compare, hierarchy, metrics, poisson, theory
from geoagg.sources import vectors as V
from geoagg.sources.scratch import written
from geoagg.sources.tables import load_table
from geoagg.workloads import query, rounded, sql
from geoagg.workloads.comparison import iceberg_sql, topk_sql
from geoagg.workloads.core import K, N

SCORE = "'score'"
U = sql.u(SCORE, "device", "key")

# --- frequency and top-K against the compression ratio --------------------------------

#: Devices by the number of documents, so that a table of any scale has full vectors.
DEVICES_SQL = "(SELECT CASE WHEN count(*) < 500 THEN 10 WHEN count(*) < 5000 THEN 50 ELSE 500 END FROM documents)"


def devices(spark: SparkSession, d: str) -> int:
    n = load_table(spark, d, "documents").count()
    return 10 if n < 500 else 50 if n < 5000 else 500


def by_ratio_sql(flow: bool) -> tuple[str, ...]:
    """x(ratio, scheme, key, truth, est) of every scheme and ratio."""
    greedy = ["gr0 AS (SELECT ratio, device, key, v, k, total, least(1.0, k * abs(v) / total) AS p FROM vr)"]
    for i in range(4):
        greedy.append(
            f"gr{i + 1} AS (SELECT ratio, device, key, v, k, total, CASE WHEN p < 1 THEN least(1.0, p * greatest(1.0, coalesce(CASE WHEN loose <> 0 THEN (k - f) / loose END, 1.0))) ELSE p END AS p FROM "
            f"(SELECT *, sum(CASE WHEN p >= 1 THEN 1 ELSE 0 END) OVER w AS f, sum(CASE WHEN p < 1 THEN p ELSE 0 END) OVER w AS loose FROM gr{i} WINDOW w AS (PARTITION BY ratio, device)))"
        )
    bucket, sign = f"{sql.h(chr(39) + 'bkt' + chr(39), 'n', 'key')} % width", f"CASE WHEN {sql.u(chr(39) + 'sgn' + chr(39), 'n', 'key')} < 0.5 THEN 1.0 ELSE -1.0 END"
    return (
        sql.tokens(DEVICES_SQL, flow), f"vu AS (SELECT *, {U} AS u, count(*) OVER (PARTITION BY device) AS n, sum(abs(v)) OVER (PARTITION BY device) AS total FROM v)",
        "vs AS (SELECT *, (1 / u - 1) * v * v AS score FROM vu)",
        "vq AS (SELECT *, row_number() OVER (PARTITION BY device ORDER BY score DESC, key) AS rn, row_number() OVER (PARTITION BY device ORDER BY abs(v) DESC, key) AS rv FROM vs)",
        f"vr AS (SELECT vq.*, ratio, CAST(greatest(1, floor(n / ratio)) AS BIGINT) AS k FROM vq, (VALUES {', '.join(f'({r})' for r in compare.RATIOS)}) z(ratio))",
        "cr AS (SELECT ratio, device, any_value(k) AS k, coalesce(max(CASE WHEN rn = k + 1 THEN score END), 0) AS c, CASE WHEN count(*) > any_value(k) THEN max(CASE WHEN rn = k THEN score END) ELSE 0 END AS c_bar FROM vr GROUP BY 1, 2)",
        *greedy, "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)",
        "g AS (SELECT ratio, key, sum(v + c / v) AS est, sum(v) AS raw_sum FROM vr JOIN cr USING (ratio, device) WHERE rn <= vr.k GROUP BY 1, 2)",
        "bound AS (SELECT ratio, sum(c_bar) AS var_bound, CAST(floor(avg(k)) AS BIGINT) * 2 // 3 AS width FROM cr GROUP BY ratio)",
        "o AS (SELECT g.ratio, key, CASE WHEN est * est * est / (est * est + var_bound) / raw_sum > 100 THEN 0 ELSE est END AS est FROM g JOIN bound USING (ratio))",
        f"cs AS (SELECT ratio, n AS row_, {bucket} AS bucket, sum({sign} * truth) AS cell FROM t, bound, range(3) r(n) GROUP BY 1, 2, 3)",
        f"ck AS (SELECT q.ratio, q.key, q.sign * coalesce(cell, 0) AS one FROM (SELECT ratio, key, n, {bucket} AS bucket, {sign} AS sign FROM t, bound, range(3) r(n)) q LEFT JOIN cs ON cs.ratio = q.ratio AND cs.row_ = q.n AND cs.bucket = q.bucket)",
        f"""a AS (SELECT ratio, 'rfs' AS scheme, key, est FROM g UNION ALL SELECT ratio, 'rfs_os', key, est FROM o
  UNION ALL SELECT ratio, 'topk', key, sum(v) FROM vr WHERE rv <= k GROUP BY 1, 3
  UNION ALL SELECT ratio, 'iceberg', key, sum(v / least(1.0, k * abs(v) / total)) FROM vr WHERE u < least(1.0, k * abs(v) / total) GROUP BY 1, 3
  UNION ALL SELECT ratio, 'magnitude', key, sum(v / p) FROM gr4 WHERE {U} < p GROUP BY 1, 3
  UNION ALL SELECT ratio, 'uniform', key, sum(v / least(1.0, k / n)) FROM vr WHERE u < least(1.0, k / n) GROUP BY 1, 3
  UNION ALL SELECT ratio, 'count_sketch', key, median(one) FROM ck GROUP BY 1, 3)""",
        "s AS (SELECT DISTINCT ratio, scheme FROM a)",
        "x AS (SELECT s.ratio, s.scheme, t.key, truth, coalesce(est, 0) AS est, coalesce(est, 0) - truth AS err FROM s CROSS JOIN t LEFT JOIN a ON a.ratio = s.ratio AND a.scheme = s.scheme AND a.key = t.key)",
    )


TOP = 100
_FREQUENCY = "f AS (SELECT ratio, scheme, sqrt(avg(err * err)) AS rmse, avg(abs(err)) AS mae FROM x GROUP BY 1, 2)"
_TOPS = f"""tt AS (SELECT key FROM t ORDER BY truth DESC, key LIMIT {TOP}),
ra AS (SELECT ratio, scheme, key FROM (SELECT *, row_number() OVER (PARTITION BY ratio, scheme ORDER BY round(est, 6) DESC, key) AS rn FROM x) WHERE rn <= {TOP}),
pr AS (SELECT ratio, scheme, count(*) / {TOP}.0 AS precision FROM ra SEMI JOIN tt USING (key) GROUP BY 1, 2),
tm AS (SELECT ratio, scheme, avg(abs(err)) AS topk_mae FROM x SEMI JOIN tt USING (key) GROUP BY 1, 2)"""


def estimates(spark: SparkSession, d: str, flow: bool) -> DataFrame:
    return compare.estimates_by_ratio(V.token_vectors(spark, d, devices(spark, d), flow=flow))


for _flow in (False, True):
    _at = "flow" if _flow else "iid"

    @query(sql.with_(*by_ratio_sql(_flow), _FREQUENCY) + "SELECT CAST(ratio AS INTEGER) AS ratio, scheme, round(rmse, 4) AS rmse, round(mae, 4) AS mae FROM f", name=f"frequency_by_ratio_{_at}")
    def _frequency(spark: SparkSession, d: str, flow: bool = _flow) -> DataFrame:
        """Global frequency of words: errors of every scheme at every compression ratio."""
        return rounded(compare.frequency_report(estimates(spark, d, flow)), 4, "rmse", "mae")

    @query(sql.with_(*by_ratio_sql(_flow), _TOPS) + "SELECT CAST(tm.ratio AS INTEGER) AS ratio, tm.scheme, coalesce(precision, 0) AS precision, round(topk_mae, 6) AS topk_mae FROM tm LEFT JOIN pr USING (ratio, scheme)", name=f"topk_by_ratio_{_at}")
    def _topk(spark: SparkSession, d: str, flow: bool = _flow) -> DataFrame:
        """The 100 most frequent words: precision and error of every scheme at every ratio."""
        return rounded(compare.topk_report(estimates(spark, d, flow), TOP), 6, "topk_mae")

    @query(
        sql.with_(*by_ratio_sql(_flow), _FREQUENCY, _TOPS, "z AS (SELECT f.*, topk_mae FROM f JOIN tm USING (ratio, scheme))")
        + "SELECT z.scheme, round(avg(z.rmse / w.rmse), 4) AS rmse_factor, round(avg(z.mae / w.mae), 4) AS mae_factor, round(avg(z.topk_mae / w.topk_mae), 4) AS topk_mae_factor FROM z JOIN z w ON z.ratio = w.ratio AND w.scheme = 'rfs_os' WHERE z.scheme <> 'rfs_os' GROUP BY z.scheme",
        name=f"improvement_factors_{_at}",
    )
    def _factors(spark: SparkSession, d: str, flow: bool = _flow) -> DataFrame:
        """How many times our error the other schemes have, averaged over the ratios."""
        x = estimates(spark, d, flow)
        both = compare.frequency_report(x).join(compare.topk_report(x, TOP).select("ratio", "scheme", "topk_mae"), ["ratio", "scheme"])
        names = ("rmse", "mae", "topk_mae")
        return rounded(compare.factors(both, names), 4, *(f"{n}_factor" for n in names))


# --- errors with and without suppression of outliers ----------------------------------

SHARES = [0.5, 0.9, 0.99, 0.999]
_QUANTILES = " UNION ALL ".join(f"SELECT scheme, CAST({s} AS DOUBLE) AS share, round(quantile_cont(a, {s}), 4) AS abs_error, round(quantile_cont(r, {s}), 4) AS rel_error FROM x GROUP BY scheme" for s in SHARES)


@query(
    sql.with_(sql.tokens(N), sql.rfs(K), sql.comb(), "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)", "y AS (SELECT 'rfs_os' AS scheme, truth, coalesce(est_clean, 0) AS est FROM t LEFT JOIN o USING (key) UNION ALL SELECT 'rfs', truth, coalesce(est, 0) FROM t LEFT JOIN o USING (key))", "x AS (SELECT scheme, abs(est - truth) AS a, abs(est - truth) / truth AS r FROM y)")
    + _QUANTILES
)
def metric_error_quantiles(spark: SparkSession, d: str) -> DataFrame:
    """Quantiles of the absolute and relative error, with and without suppression."""
    from geoagg.operators import ranked

    v = V.token_vectors(spark, d, N)
    e = ranked.ranked_fixed_size(v, K)
    clean = central.suppress_outliers(central.combine(e, ranked.headers(e)))
    truth = central.exact_aggregate(v)
    one = lambda name, column: metrics.error_quantiles(truth, clean.select("key", F.col(column).alias("est")), SHARES).withColumn("scheme", F.lit(name))
    return rounded(one("rfs", "est").unionByName(one("rfs_os", "est_clean")), 4, "abs_error", "rel_error")


# --- trees ----------------------------------------------------------------------------

#: Leaves, leaves of a parent, and budgets: 10 000 leaves under 100 parents on large tables.
LEAVES_SQL = "(SELECT CASE WHEN count(*) < 5000 THEN 400 ELSE 10000 END FROM documents)"
PER_SQL = "(SELECT CASE WHEN count(*) < 5000 THEN 20 ELSE 100 END FROM documents)"
LEAF_K, PARENT_K = 40, 200
TREE_WIDTH = metrics.sketch_width(PARENT_K)


def tree_sql() -> tuple[str, ...]:
    """x(scheme, key, truth, est) at the root of a two-level tree."""
    lift = lambda e, out: f"{out} AS (SELECT device // {PER_SQL} AS device, key, sum(est) AS v FROM {e} GROUP BY 1, 2)"
    bucket, sign = f"{sql.h(chr(39) + 'bkt' + chr(39), 'n', 'key')} % {TREE_WIDTH}", f"CASE WHEN {sql.u(chr(39) + 'sgn' + chr(39), 'n', 'key')} < 0.5 THEN 1.0 ELSE -1.0 END"
    return (
        sql.tokens(LEAVES_SQL), sql.rfs(LEAF_K, salt="'score0'", x="0"), lift("e0", "v1"), sql.rfs(PARENT_K, "v1", salt="'score1'", x="1"),
        topk_sql(LEAF_K, x="0"), lift("tk0", "w1"), topk_sql(PARENT_K, "w1", "1"),
        iceberg_sql(LEAF_K, x="0", salt="'score0'"), lift("ib0", "i1"), iceberg_sql(PARENT_K, "i1", "1", "'score1'"),
        "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)",
        f"cs AS (SELECT n AS row_, {bucket} AS bucket, sum({sign} * truth) AS cell FROM t, range(3) r(n) GROUP BY 1, 2)",
        f"ce AS (SELECT key, median(one) AS est FROM (SELECT q.key, q.sign * coalesce(cell, 0) AS one FROM (SELECT key, n, {bucket} AS bucket, {sign} AS sign FROM t, range(3) r(n)) q LEFT JOIN cs ON cs.row_ = q.n AND cs.bucket = q.bucket) GROUP BY key)",
        "a AS (SELECT 'rfs' AS scheme, key, sum(est) AS est FROM e1 GROUP BY key UNION ALL SELECT 'topk', key, sum(est) FROM tk1 GROUP BY key UNION ALL SELECT 'iceberg', key, sum(est) FROM ib1 GROUP BY key UNION ALL SELECT 'count_sketch', key, est FROM ce)",
        "s AS (SELECT DISTINCT 1 AS ratio, scheme FROM a)",
        "x AS (SELECT ratio, s.scheme, t.key, truth, coalesce(est, 0) AS est, coalesce(est, 0) - truth AS err FROM s CROSS JOIN t LEFT JOIN a ON a.scheme = s.scheme AND a.key = t.key)",
    )


def tree_estimates(spark: SparkSession, d: str) -> DataFrame:
    large = load_table(spark, d, "documents").count() >= 5000
    v = V.token_vectors(spark, d, 10_000 if large else 400, many=True)
    parent = F.floor(F.col("device") / (100 if large else 20)).cast("long")
    truth = written(V.word_counts(spark, d), "truth")
    out = hierarchy.tree_encode(v, parent, LEAF_K, PARENT_K)
    # Cells add up on the way to the root, so a tree of sketches is one sketch.
    cells = baselines.count_sketch_encode(truth.select("key", F.col("truth").alias("v")), TREE_WIDTH)
    out = out.unionByName(baselines.count_sketch_estimate(cells, truth, TREE_WIDTH).select(F.lit("count_sketch").alias("scheme"), "key", "est"))
    names = spark.createDataFrame([(n,) for n in (*hierarchy.TREE_ENCODERS, "count_sketch")], "scheme string")
    met = truth.crossJoin(F.broadcast(names)).join(out, ["scheme", "key"], "left")
    return written(met.select(F.lit(1).alias("ratio"), "scheme", "key", "truth", F.coalesce("est", F.lit(0.0)).alias("est")), "estimates")


@query(sql.with_(*tree_sql(), _FREQUENCY) + "SELECT scheme, round(rmse, 4) AS rmse, round(mae, 4) AS mae FROM f")
def tree_frequency(spark: SparkSession, d: str) -> DataFrame:
    """Errors of all schemes at the root of a tree of devices."""
    return rounded(compare.frequency_report(tree_estimates(spark, d)).drop("ratio"), 4, "rmse", "mae")


@query(sql.with_(*tree_sql(), _TOPS) + "SELECT tm.scheme, coalesce(precision, 0) AS precision, round(topk_mae, 6) AS topk_mae FROM tm LEFT JOIN pr USING (ratio, scheme)")
def tree_topk(spark: SparkSession, d: str) -> DataFrame:
    """The 100 most frequent words at the root of a tree of devices."""
    return rounded(compare.topk_report(tree_estimates(spark, d), TOP).drop("ratio"), 6, "topk_mae")


# --- sizes and variances, by repeated draws -------------------------------------------

DRAWS, SIZE = 500, 100
_DRAWN = f"s AS (SELECT t.i AS seed, v.device, key, v, c, {sql.u(SCORE, 'v.device', 'key', seed='t.i')} AS u FROM v JOIN cc ON v.device = cc.device, range({{n}}) t(i))"


@query(
    sql.with_(
        sql.events("value"), sql.bisect(SIZE), _DRAWN.format(n=DRAWS),
        "q AS (SELECT *, row_number() OVER (PARTITION BY seed, device ORDER BY (1 / u - 1) * v * v DESC, key) AS rn, dense_rank() OVER (ORDER BY device) - 1 AS d FROM s)",
        f"y AS (SELECT seed * (SELECT count(DISTINCT device) FROM v) + any_value(d) AS place, sum(CASE WHEN u < v * v / (v * v + c) THEN 1 ELSE 0 END) AS evp, sum(CASE WHEN rn <= {SIZE} THEN 1 ELSE 0 END) AS rfs FROM q GROUP BY seed, device)",
    )
    + "SELECT CAST(n AS BIGINT) AS n, CAST(max(evp) AS BIGINT) AS evp_max, CAST(max(rfs) AS BIGINT) AS rfs_max FROM y, (VALUES (100), (500), (1000), (2500)) z(n) WHERE place < n GROUP BY n"
)
def evp_size_spread(spark: SparkSession, d: str) -> DataFrame:
    """Largest sample among more and more devices: the Poisson sampler overshoots K, the ranked one never does.

    A device is a vector with randomness of its own: 500 draws of each event type.
    """
    v = V.event_vectors(spark, d, "value")
    names = sorted(r[0] for r in v.select("device").distinct().collect())
    order = spark.createDataFrame(list(enumerate(names)), "d long, device string")
    evp = poisson.size_spread(v, poisson.solve_c(v, SIZE), spark.range(DRAWS).withColumnRenamed("id", "seed")).withColumnRenamed("sent", "evp")
    rfs = theory.replicates(v, SIZE, DRAWS).groupBy("seed", "device").agg(F.count(F.lit(1)).alias("rfs"))
    both = evp.join(rfs, ["seed", "device"]).join(F.broadcast(order), "device").withColumn("place", F.col("seed") * len(names) + F.col("d"))
    upto = spark.createDataFrame([(100,), (500,), (1000,), (2500,)], "n long")
    return both.join(F.broadcast(upto), F.col("place") < F.col("n")).groupBy("n").agg(F.max("evp").cast("long").alias("evp_max"), F.max("rfs").cast("long").alias("rfs_max"))


SEEDS, GAPS = 200, (10, 30, 60, 100)


def _gap_sql(k: int) -> str:
    return f"""SELECT {k} AS k, r.device, round(avg(score) / any_value(x.c) - 1, 5) + 0.0 AS gap FROM (SELECT *, row_number() OVER (PARTITION BY seed, device ORDER BY score DESC, key) AS rn FROM sc) r
  JOIN cc{k} x ON r.device = x.device WHERE rn = {k} + 1 AND x.c > 0 GROUP BY r.device"""


@query(
    sql.with_(
        sql.events("value"), f"sc AS (SELECT t.i AS seed, device, key, v, (1 / {sql.u(SCORE, 'device', 'key', seed='t.i')} - 1) * v * v AS score FROM v, range({SEEDS}) t(i))",
        *(sql.bisect(k).replace("lw", f"lw{k}").replace("bi.", f"bi{k}.").replace("FROM bi ", f"FROM bi{k} ").replace("bi AS", f"bi{k} AS").replace("cc AS", f"cc{k} AS") for k in GAPS),
    )
    + " UNION ALL ".join(_gap_sql(k) for k in GAPS)
)
def theory_variance_gap(spark: SparkSession, d: str) -> DataFrame:
    """Mean constant of the ranked sampler over draws against the equal-variance one, at several sizes."""
    v = V.event_vectors(spark, d, "value")
    out = None
    for k in GAPS:
        mean = theory.replicates(v, k, SEEDS).select("seed", "device", "c").distinct().groupBy("device").agg(F.avg("c").alias("mean"))
        one = mean.join(poisson.solve_c(v, k), "device").where("c > 0").select(F.lit(k).alias("k"), "device", F.round(F.col("mean") / F.col("c") - 1, 5).alias("gap"))
        out = one if out is None else out.union(one)
    return out


@query(
    sql.with_(sql.events("value"), sql.bisect(30), _DRAWN.format(n=SEEDS), f"k AS (SELECT device, key, any_value(c) AS c, sum(CASE WHEN u < v * v / (v * v + c) THEN c * c / (v * v) ELSE v * v END) / {SEEDS} AS var FROM s WHERE c > 0 GROUP BY 1, 2)")
    + "SELECT device, round(any_value(c), 3) AS c, round(avg(var) / any_value(c), 5) AS mean_ratio, round(max(var) / any_value(c), 5) AS max_ratio FROM k GROUP BY device"
)
def theory_evp_variance(spark: SparkSession, d: str) -> DataFrame:
    """Measured variance of every coordinate of the equal-variance sampler over its constant: 1, whatever the value."""
    v = V.event_vectors(spark, d, "value")
    rows = poisson.with_probability(v, poisson.solve_c(v, 30)).where("c > 0").crossJoin(F.broadcast(spark.range(SEEDS).withColumnRenamed("id", "seed")))
    return rounded(rounded(theory.coordinate_variance(rows, SEEDS), 5, "mean_ratio", "max_ratio"), 3, "c")


@query(
    sql.with_(
        sql.events("value"), f"s AS (SELECT t.i AS seed, device, key, v, (1 / {sql.u(SCORE, 'device', 'key', seed='t.i')} - 1) * v * v AS score FROM v, range({SEEDS}) t(i))",
        "r AS (SELECT *, row_number() OVER (PARTITION BY seed, device ORDER BY score DESC, key) AS rn FROM s)",
        "c AS (SELECT seed, device, max(CASE WHEN rn = 31 THEN score END) AS c, max(CASE WHEN rn = 30 THEN score END) AS c_bar FROM r GROUP BY 1, 2 HAVING count(*) > 30)",
        f"k AS (SELECT r.device, key, sum(CASE WHEN rn <= 30 THEN c * c / (v * v) ELSE v * v END) / {SEEDS} AS var FROM r JOIN c ON r.seed = c.seed AND r.device = c.device GROUP BY 1, 2)",
        "m AS (SELECT device, avg(c) AS c, avg(c_bar) AS c_bar FROM c GROUP BY device)",
    )
    + "SELECT k.device, round(avg(var) / any_value(m.c), 5) AS mean_over_c, round(avg(var) / any_value(m.c_bar), 5) AS mean_over_bound FROM k JOIN m ON k.device = m.device GROUP BY k.device"
)
def theory_rfs_variance(spark: SparkSession, d: str) -> DataFrame:
    """Measured variance of the ranked sampler, over its mean constant (about 1) and over its mean bound (at most about 1)."""
    v = V.event_vectors(spark, d, "value")
    return rounded(theory.ranked_variance(v, 30, SEEDS), 5, "mean_over_c", "mean_over_bound")


SPREADS = (0.0, 0.25, 0.5)


@query(
    sql.with_(
        sql.events("value"), sql.bisect(30), f"s AS (SELECT t.i AS seed, v.device, key, v, v * v / (v * v + c) AS p, {sql.u(SCORE, 'v.device', 'key', seed='t.i')} AS u, {sql.u(chr(39) + 'coin' + chr(39), 'v.device', 'key', seed='t.i')} AS coin FROM v JOIN cc ON v.device = cc.device, range({SEEDS}) t(i))",
        f"k AS (SELECT spread, device, key, any_value(v) AS v, any_value(p) AS p, sum(CASE WHEN u < p THEN (v / p * (1 + CASE WHEN coin < 0.5 THEN spread ELSE -spread END) - v) ** 2 ELSE v * v END) / {SEEDS} AS var FROM s, (VALUES {', '.join(f'(CAST({x} AS DOUBLE))' for x in SPREADS)}) z(spread) GROUP BY 1, 2, 3)",
    )
    + "SELECT spread, round(sum(var) / sum((1 / p - 1) * v * v), 5) AS measured, round(sum((1 / p - 1) * v * v + spread * spread * v * v / p) / sum((1 / p - 1) * v * v), 5) AS expected FROM k WHERE p < 1 GROUP BY spread"
)
def theory_poisson_is_best(spark: SparkSession, d: str) -> DataFrame:
    """At given inclusion probabilities, unbiased values other than v / p only add variance: summed variance over that of v / p."""
    v = V.event_vectors(spark, d, "value")
    rows = poisson.with_probability(v, poisson.solve_c(v, 30)).where("p < 1")
    return rounded(theory.spread_variance(rows, SPREADS, SEEDS), 5, "measured", "expected")
