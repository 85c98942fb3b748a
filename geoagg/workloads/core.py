"""Samplers, incremental mode, combine, state and tree queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.functions.rng import SEED, u52
from geoagg.functions.scores import rank_score, register_sql, scaled
from geoagg.operators import central, hierarchy, poisson, ranked
from geoagg.sources import vectors as V
from geoagg.sources.tables import load_table, vector_from_list
from geoagg.workloads import query, rounded, sql

N, K = 50, 100
PN, PK = 20, 50
EXAMPLE = [(0, "1", 4.52), (0, "2", 3.13), (0, "3", 0.89), (0, "4", 0.66), (0, "5", 0.31), (0, "6", 0.16)]
UNIFORMS = [0.80, 0.49, 0.68, 0.16, 0.29, 0.74]
_EX = "ex(device, key, v, u) AS (VALUES " + ", ".join(f"(0, '{k}', CAST({v} AS DOUBLE), CAST({u} AS DOUBLE))" for (_, k, v), u in zip(EXAMPLE, UNIFORMS, strict=True)) + ")"


@query(sql.with_(_EX, "v AS (SELECT device, key, v FROM ex)", sql.bisect(3)) + "SELECT key, v, round(c, 5) AS c, round(v * v / (v * v + c), 5) AS p, round(v + c / v, 5) AS est FROM v JOIN cc USING (device)")
def golden_evp_example(spark: SparkSession, d: str) -> DataFrame:  # noqa: ARG001
    v = vector_from_list(spark, EXAMPLE)
    rows = poisson.with_probability(v, poisson.solve_c(v, 3)).withColumn("est", scaled(F.col("v"), F.col("c")))
    return rounded(rows.select("key", "v", "c", "p", "est"), 5, "c", "p", "est")


@query(
    sql.with_(_EX, "s AS (SELECT *, (1 / u - 1) * v * v AS score FROM ex)", "r AS (SELECT *, row_number() OVER (ORDER BY score DESC, key) AS rn FROM s)", "c AS (SELECT max(CASE WHEN rn = 4 THEN score END) AS c FROM r)")
    + "SELECT key, round(score, 5) AS score, round(c, 5) AS c, round(v + c / v, 5) AS est FROM r, c WHERE rn <= 3"
)
def golden_rfs_example(spark: SparkSession, d: str) -> DataFrame:  # noqa: ARG001
    rows = spark.createDataFrame([(*r, u) for r, u in zip(EXAMPLE, UNIFORMS, strict=True)], "device long, key string, v double, u double")
    top = ranked.best(rows.withColumn("score", rank_score(F.col("v"), F.col("u"))), 3)
    return rounded(ranked.finish(top).select("key", "score", "c", "est"), 5, "score", "c", "est")


def entries_out(e: DataFrame, digits: int = 4) -> DataFrame:
    return rounded(e.select("device", "key", "v", "c", "est"), digits, "v", "c", "est")


ENTRIES = "SELECT device, key, round(v, 4) AS v, round(c, 4) AS c, round(est, 4) AS est FROM e"
SUMS = "SELECT key, round(est, {n}) AS est, round(raw_sum, {n}) AS raw_sum, n_contrib, round(var_bound, {n}) AS var_bound, round(degree, {n}) AS degree, is_outlier, round(est_clean, {n}) AS est_clean FROM o"


def sums_out(e: DataFrame, digits: int = 4, heads: DataFrame | None = None) -> DataFrame:
    s = central.suppress_outliers(central.combine(e, ranked.headers(e) if heads is None else heads))
    return rounded(s, digits, "est", "raw_sum", "var_bound", "degree", "est_clean")


@query(sql.with_(sql.tokens(N), sql.rfs(K)) + ENTRIES)
def rfs_sample_tokens_iid(spark: SparkSession, d: str) -> DataFrame:
    return entries_out(ranked.ranked_fixed_size(V.token_vectors(spark, d, N), K))


@query(sql.with_(sql.tokens(N, flow=True), sql.rfs(K)) + ENTRIES)
def rfs_sample_tokens_flow(spark: SparkSession, d: str) -> DataFrame:
    return entries_out(ranked.ranked_fixed_size(V.token_vectors(spark, d, N, flow=True), K))


@query(sql.with_(sql.tokens(N), sql.rfs(K), sql.comb()) + SUMS.format(n=4))
def rfs_estimate_tokens_iid(spark: SparkSession, d: str) -> DataFrame:
    return sums_out(ranked.ranked_fixed_size(V.token_vectors(spark, d, N), K))


@query(sql.with_(sql.parts(PN), sql.rfs(PK), sql.comb()) + SUMS.format(n=4))
def rfs_estimate_partkey_iid(spark: SparkSession, d: str) -> DataFrame:
    return sums_out(ranked.ranked_fixed_size(V.part_vectors(spark, d, PN), PK))


@query(sql.with_(sql.parts(PN, flow=True), sql.rfs(PK), sql.comb()) + SUMS.format(n=4))
def rfs_estimate_partkey_flow(spark: SparkSession, d: str) -> DataFrame:
    return sums_out(ranked.ranked_fixed_size(V.part_vectors(spark, d, PN, flow=True), PK))


@query(sql.with_(sql.events("value"), sql.rfs(20), sql.comb()) + SUMS.format(n=3))
def rfs_estimate_user_events(spark: SparkSession, d: str) -> DataFrame:
    return sums_out(ranked.ranked_fixed_size(V.event_vectors(spark, d, "value"), 20), 3)


@query(sql.with_(sql.ACCOUNTS, sql.rfs(10), sql.comb()) + SUMS.format(n=2))
def rfs_signed_acctbal(spark: SparkSession, d: str) -> DataFrame:
    return sums_out(ranked.ranked_fixed_size(V.account_vectors(spark, d), 10), 2)


BUDGETS = "b AS (SELECT DISTINCT device, CAST(10 + device % 5 * 10 AS BIGINT) AS k FROM v)"


def spread_budgets(v: DataFrame) -> DataFrame:
    return v.select("device").distinct().withColumn("k", 10 + F.col("device") % 5 * 10)


@query(sql.with_(sql.parts(PN), BUDGETS, sql.rfs("b")) + "SELECT device, key, k, round(est, 4) AS est FROM e")
def rfs_per_device_budget(spark: SparkSession, d: str) -> DataFrame:
    v = V.part_vectors(spark, d, PN)
    return rounded(ranked.ranked_fixed_size(v, spread_budgets(v)).select("device", "key", "k", "est"), 4, "est")


@query(sql.with_(sql.events()) + "SELECT key, sum(v) AS est, CAST(0 AS DOUBLE) AS var_bound FROM v GROUP BY key")
def rfs_k_exceeds_nnz(spark: SparkSession, d: str) -> DataFrame:
    v = V.event_vectors(spark, d)
    # A budget of 1 000, or more where a device has more values.
    budgets = v.groupBy("device").agg(F.greatest(F.lit(1000), F.count(F.lit(1))).alias("k"))
    e = ranked.ranked_fixed_size(v, budgets)
    return central.combine(e, ranked.headers(e)).select("key", "est", "var_bound")


for _strategy in ("threshold", "array", "arrow"):

    @query(sql.with_(sql.parts(PN), sql.rfs(PK)) + ENTRIES, name=f"rfs_{_strategy}_strategy")
    def _by_strategy(spark: SparkSession, d: str, strategy: str = _strategy) -> DataFrame:
        return entries_out(ranked.ranked_fixed_size(V.part_vectors(spark, d, PN), PK, strategy=strategy))


@query(
    sql.with_(
        "x AS (SELECT vec_id, unnest(range(len(embedding))) AS pos, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings)",
        f"s AS (SELECT *, (1 / {sql.u(chr(39) + 'score' + chr(39), 'vec_id', 'pos')} - 1) * v * v AS score FROM x)",
        "r AS (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY score DESC) AS rn FROM s)",
        "c AS (SELECT vec_id, max(CASE WHEN rn = 17 THEN score END) AS c FROM r GROUP BY vec_id)",
    )
    + "SELECT vec_id, CAST(pos AS INTEGER) AS pos, round(v + c / v, 5) AS est FROM r JOIN c USING (vec_id) WHERE rn <= 16"
)
def rfs_array_kernel(spark: SparkSession, d: str) -> DataFrame:
    x = load_table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda e: e.cast("double")).alias("v"))
    u = F.transform(F.sequence(F.lit(0), F.size("v") - 1), lambda i: u52(SEED, "score", F.col("vec_id"), i))
    est = x.select("vec_id", F.posexplode(ranked.rfs_array(F.col("v"), u, 16)).alias("pos", "est"))
    return rounded(est.where("est <> 0"), 5, "est")


@query(sql.with_(sql.events()) + f"SELECT device, key, round((1 / {sql.u(chr(39) + 'score' + chr(39), 'device', 'key')} - 1) * v * v, 4) AS score FROM v")
def rfs_sql_functions(spark: SparkSession, d: str) -> DataFrame:
    register_sql(spark)
    V.event_vectors(spark, d).createOrReplaceTempView("geoagg_events")
    return spark.sql(f"SELECT device, key, round(rank_score(v, u52(concat_ws('|', {SEED}, 'score', device, key))), 4) AS score FROM geoagg_events")


# --- incremental mode -----------------------------------------------------------------


def nation_ranked(spark: SparkSession, d: str) -> DataFrame:
    return ranked.rank_all(V.nation_vectors(spark, d))


_NR = (sql.nations(sql.REVENUE), sql.rank(), "l AS (SELECT *, lead(score, 1, 0) OVER (PARTITION BY device ORDER BY score DESC, key) AS next_score FROM r)")


@query(sql.with_(*_NR) + "SELECT device, key, rn AS rank, round(v, 4) AS v, round(ln(score), 5) AS log_score FROM l")
def ranked_table_supplier_revenue(spark: SparkSession, d: str) -> DataFrame:
    r = nation_ranked(spark, d)
    return r.select("device", "key", F.col("rank").cast("long").alias("rank"), F.round("v", 4).alias("v"), F.round(F.ln("score"), 5).alias("log_score"))


_QR = (sql.nations(), sql.rank(), "l AS (SELECT *, lead(score, 1, 0) OVER (PARTITION BY device ORDER BY score DESC, key) AS next_score FROM r)")
_CUT = "SELECT device, key, round(v + min(next_score) OVER (PARTITION BY device) / v, 4) AS est FROM l JOIN bb USING (device) WHERE rn <= k"


def cut_out(ranked_: DataFrame, budgets: DataFrame) -> DataFrame:
    return rounded(ranked.cut_prefix(ranked_, budgets).select("device", "key", "est"), 4, "est")


def quantity_ranked(spark: SparkSession, d: str) -> DataFrame:
    return ranked.rank_all(V.nation_vectors(spark, d, "l_quantity"))


@query(sql.with_(*_QR, "bb AS (SELECT DISTINCT device, 20 + device AS k FROM v)") + _CUT)
def prefix_cut_budgets(spark: SparkSession, d: str) -> DataFrame:
    r = quantity_ranked(spark, d)
    return cut_out(r, r.select("device").distinct().withColumn("k", 20 + F.col("device")))


_TRACE = f"""tr AS (SELECT device, s AS start, e AS "end", floor({sql.u("'rate'", "device", "s")} * 200) + 50 AS bytes_per_s
  FROM (SELECT DISTINCT device FROM v), (VALUES (0.0, 10.0), (10.0, 30.0)) t(s, e))"""


def link_trace(devices: DataFrame) -> DataFrame:
    spans = F.array(*[F.struct(F.lit(a).alias("start"), F.lit(b).alias("end")) for a, b in ((0.0, 10.0), (10.0, 30.0))])
    t = devices.select("device", F.explode(spans).alias("x")).select("device", "x.start", "x.end")
    return t.withColumn("bytes_per_s", F.floor(u52(SEED, "rate", F.col("device"), F.col("start")) * 200) + 50)


@query(sql.with_(*_QR, _TRACE, 'bb AS (SELECT device, CAST(floor(sum(greatest(0.0, least("end", 20.0) - start) * bytes_per_s) / 16) AS BIGINT) AS k FROM tr GROUP BY device)').replace("'rate', device, s", "'rate', device, CAST(s AS DOUBLE)") + _CUT)
def prefix_cut_link_trace(spark: SparkSession, d: str) -> DataFrame:
    r = quantity_ranked(spark, d)
    return cut_out(r, ranked.budgets_from_link(link_trace(r.select("device").distinct()), 20.0))


@query(sql.with_(*_QR, "bb AS (SELECT DISTINCT device, CAST(floor((500 + 100 * device - 16) / 16) AS BIGINT) AS k FROM v)") + _CUT)
def prefix_cut_bytes(spark: SparkSession, d: str) -> DataFrame:
    r = quantity_ranked(spark, d)
    limits = r.select("device").distinct().withColumn("bytes", 500 + 100 * F.col("device"))
    return cut_out(r, ranked.budgets_from_bytes(limits))


@query(sql.with_(*_QR, "bb AS (SELECT DISTINCT device, CAST(40 AS BIGINT) AS k FROM v)") + _CUT)
def resize_budget(spark: SparkSession, d: str) -> DataFrame:
    r = quantity_ranked(spark, d)
    return rounded(ranked.resize(r, 40).select("device", "key", "est"), 4, "est")


# --- equal-variance Poisson -----------------------------------------------------------

EK = 50
_EV = (sql.nations(), sql.bisect(EK))


def quantities(spark: SparkSession, d: str) -> DataFrame:
    return V.nation_vectors(spark, d, "l_quantity")


@query(sql.with_(sql.nations()) + f"SELECT device, count(*) AS n, round(greatest(0, sum(v * v) / {EK} - max(v * v)), 3) AS lo, round(greatest(0, sum(v * v) / {EK} - min(v * v)), 3) AS hi FROM v GROUP BY device")
def evp_bracket(spark: SparkSession, d: str) -> DataFrame:
    return rounded(poisson.c_bracket(quantities(spark, d), EK).select("device", "n", "lo", "hi"), 3, "lo", "hi")


for _method, _name in (("bisect", "evp_constant"), ("multisection", "evp_constant_multisection"), ("histogram", "evp_constant_histogram")):

    @query(sql.with_(*_EV) + "SELECT device, round(c, 3) AS c FROM cc", name=_name)
    def _constant(spark: SparkSession, d: str, method: str = _method) -> DataFrame:
        return rounded(poisson.solve_c(quantities(spark, d), EK, method).select("device", "c"), 3, "c")


@query(sql.with_(*_EV) + "SELECT device, key, round(v * v / (v * v + c), 5) AS p FROM v JOIN cc USING (device)")
def evp_probabilities(spark: SparkSession, d: str) -> DataFrame:
    v = quantities(spark, d)
    return rounded(poisson.with_probability(v, poisson.solve_c(v, EK)).select("device", "key", "p"), 5, "p")


_EE = f"e AS (SELECT v.device, key, v, c, c AS c_bar, v + c / v AS est FROM v JOIN cc ON v.device = cc.device WHERE {sql.u(chr(39) + 'score' + chr(39), 'v.device', 'key')} < v * v / (v * v + c))"


@query(sql.with_(sql.tokens(N), sql.bisect(K), _EE) + ENTRIES)
def evp_sample_tokens(spark: SparkSession, d: str) -> DataFrame:
    return entries_out(poisson.equal_variance_poisson(V.token_vectors(spark, d, N), K))


@query(sql.with_(sql.parts(PN), sql.bisect(PK), _EE, "h AS (SELECT device, c AS c_bar FROM cc)", sql.comb()) + SUMS.format(n=4))
def evp_estimate_partkey(spark: SparkSession, d: str) -> DataFrame:
    v = V.part_vectors(spark, d, PN)
    constants = poisson.solve_c(v, PK)
    e = poisson.sample_with(v, constants)
    return sums_out(e, heads=poisson.constant_headers(constants, e))


@query(sql.with_(sql.parts(PN), f"e AS (SELECT device, key, v, v / 0.25 AS est FROM v WHERE {sql.u(chr(39) + 'score' + chr(39), 'device', 'key')} < 0.25)") + "SELECT device, key, est FROM e")
def poisson_generic(spark: SparkSession, d: str) -> DataFrame:
    return poisson.poisson_sample(V.part_vectors(spark, d, PN).withColumn("p", F.lit(0.25))).select("device", "key", "est")


# --- combine --------------------------------------------------------------------------

_PR = (sql.parts(PN), sql.rfs(PK))


@query(sql.with_(*_PR, "w AS (SELECT device, CAST(1 + device % 3 AS DOUBLE) AS weight FROM h)") + "SELECT key, round(sum(weight * est) / (SELECT sum(weight) FROM w), 4) AS est, round((SELECT sum(weight * weight * c_bar) FROM h JOIN w USING (device)) / (SELECT sum(weight) * sum(weight) FROM w), 4) AS var_bound FROM e JOIN w USING (device) GROUP BY key")
def combine_weighted(spark: SparkSession, d: str) -> DataFrame:
    e = ranked.ranked_fixed_size(V.part_vectors(spark, d, PN), PK)
    heads = ranked.headers(e)
    weights = heads.select("device", (1 + F.col("device") % 3).cast("double").alias("weight"))
    return rounded(central.combine(e, heads, weights=weights).select("key", "est", "var_bound"), 4, "est", "var_bound")


@query(sql.with_(*_PR, sql.comb()) + "SELECT key, round(degree, 4) AS degree, round(greatest(0, 1 - CASE WHEN degree = 0 THEN 0 ELSE 1 / degree END), 4) AS confidence FROM d")
def outlier_degree(spark: SparkSession, d: str) -> DataFrame:
    e = ranked.ranked_fixed_size(V.part_vectors(spark, d, PN), PK)
    s = central.with_degree(central.combine(e, ranked.headers(e)))
    return s.select("key", F.round("degree", 4).alias("degree"), F.round(central.degree_to_confidence(F.col("degree")), 4).alias("confidence"))


@query(sql.with_(*_PR, sql.comb()) + "SELECT key, round(est, 4) AS est, round(est - 1.959963984540054 * sqrt(var_bound), 4) AS low, round(est + 1.959963984540054 * sqrt(var_bound), 4) AS high FROM g")
def error_bars(spark: SparkSession, d: str) -> DataFrame:
    e = ranked.ranked_fixed_size(V.part_vectors(spark, d, PN), PK)
    return rounded(central.with_interval(central.combine(e, ranked.headers(e))).select("key", "est", "low", "high"), 4, "est", "low", "high")


@query(sql.with_(sql.parts(PN, name="v0"), "v AS (SELECT device, key, CAST(1 AS DOUBLE) AS v FROM v0)", sql.rfs(PK), sql.comb()) + "SELECT key, round(est, 4) AS est, n_contrib FROM g")
def count_presence(spark: SparkSession, d: str) -> DataFrame:
    e = ranked.ranked_fixed_size(V.presence(V.part_vectors(spark, d, PN)), PK)
    return rounded(central.combine(e, ranked.headers(e)).select("key", "est", "n_contrib"), 4, "est")


@query(
    sql.with_(sql.parts(PN, measure="l_quantity", name="vs"), sql.parts(PN, name="vn"), sql.rfs(PK, "vs", x="1"), sql.rfs(PK, "vn", salt="'score2'", x="2"), sql.comb("1"), sql.comb("2"))
    + "SELECT key, round(coalesce(g1.est, 0), 3) AS total, round(coalesce(g2.est, 0), 4) AS n, round(coalesce(CASE WHEN g2.est <> 0 THEN coalesce(g1.est, 0) / g2.est END, 0), 4) AS average FROM g1 FULL JOIN g2 USING (key)"
)
def average_ratio(spark: SparkSession, d: str) -> DataFrame:
    s = ranked.ranked_fixed_size(V.part_vectors(spark, d, PN, measure="l_quantity"), PK)
    n = ranked.ranked_fixed_size(V.part_vectors(spark, d, PN), PK, salt="score2")
    out = central.estimate_average(central.combine(s, ranked.headers(s)), central.combine(n, ranked.headers(n)))
    return rounded(rounded(out, 4, "n", "average"), 3, "total")


@query(sql.with_(sql.tokens(N), sql.rfs(K)) + "SELECT round(avg(c_bar / c - 1), 6) AS gap, count(*) AS devices FROM h WHERE c > 0")
def bound_gap(spark: SparkSession, d: str) -> DataFrame:
    from geoagg.operators.metrics import bound_gap as gap

    return rounded(gap(ranked.headers(ranked.ranked_fixed_size(V.token_vectors(spark, d, N), K))), 6, "gap")


# --- state ----------------------------------------------------------------------------


@query(sql.with_(sql.tokens(N)) + "SELECT key, sum(v) AS est FROM v GROUP BY key")
def state_exact_tokens(spark: SparkSession, d: str) -> DataFrame:
    return central.exact_aggregate(V.token_vectors(spark, d, N))


@query(sql.with_(sql.tokens(N), sql.rfs(K), sql.comb()) + "SELECT key, round(est, 4) AS est, round(est_clean, 4) AS est_clean FROM o ORDER BY o.est DESC, key LIMIT 100")
def state_topk_rfs(spark: SparkSession, d: str) -> DataFrame:
    e = ranked.ranked_fixed_size(V.token_vectors(spark, d, N), K)
    top = central.state_topk(central.suppress_outliers(central.combine(e, ranked.headers(e))), 100)
    return rounded(top.select("key", "est", "est_clean"), 4, "est", "est_clean")


@query(sql.with_(sql.tokens(N)) + "SELECT key, sum(v) AS est FROM v GROUP BY key ORDER BY est DESC, key LIMIT 100")
def state_topk_exact(spark: SparkSession, d: str) -> DataFrame:
    return central.state_topk(central.exact_aggregate(V.token_vectors(spark, d, N)), 100)


@query(sql.with_(*_PR, sql.comb(), "k AS (SELECT DISTINCT p_partkey AS key FROM part WHERE p_size = 10)") + "SELECT k.key, round(coalesce(est, 0), 4) AS est, coalesce(n_contrib, 0) AS n_contrib FROM k LEFT JOIN g ON k.key = g.key")
def state_lookup(spark: SparkSession, d: str) -> DataFrame:
    e = ranked.ranked_fixed_size(V.part_vectors(spark, d, PN), PK)
    keys = load_table(spark, d, "part").where("p_size = 10").select(F.col("p_partkey").alias("key"))
    return rounded(central.lookup(central.combine(e, ranked.headers(e)), keys), 4, "est")


# --- tree -----------------------------------------------------------------------------

LEAVES, PER, LEAF_K, PARENT_K = 400, 20, 40, 200
_TREE = (
    sql.tokens(LEAVES),
    sql.rfs(LEAF_K, salt="'score0'", x="0"),
    f"v1 AS (SELECT device // {PER} AS device, key, sum(est) AS v FROM e0 GROUP BY 1, 2)",
    sql.rfs(PARENT_K, "v1", salt="'score1'", x="1"),
    f"hb AS (SELECT h1.device, h1.k, h1.k_sent, h1.c, h1.c_bar, h1.c_bar + carried AS bound FROM h1 JOIN (SELECT device // {PER} AS device, sum(c_bar) AS carried FROM h0 GROUP BY 1) x USING (device))",
)


def token_tree(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    parent = F.floor(F.col("device") / PER).cast("long")
    return hierarchy.tree_aggregate(V.token_vectors(spark, d, LEAVES), [parent], [LEAF_K, PARENT_K])


@query(sql.with_(*_TREE) + "SELECT key, round(sum(est), 3) AS est, round(sum(v), 3) AS raw_sum, count(*) AS n_contrib, round((SELECT sum(bound) FROM hb), 2) AS var_bound FROM e1 GROUP BY key")
def tree_two_level_tokens(spark: SparkSession, d: str) -> DataFrame:
    return rounded(rounded(token_tree(spark, d)[0], 3, "est", "raw_sum"), 2, "var_bound")


@query(sql.with_(*_TREE) + "SELECT device, k_sent, round(c_bar, 3) AS c_bar, round(bound, 3) AS bound FROM hb")
def tree_bounds(spark: SparkSession, d: str) -> DataFrame:
    return rounded(token_tree(spark, d)[1].select("device", "k_sent", "c_bar", "bound"), 3, "c_bar", "bound")


_NATURAL = (
    "v AS (SELECT l_suppkey * 10000 + s_nationkey * 100 + n_regionkey AS device, l_partkey AS key, sum(l_quantity) AS v FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY 1, 2)",
    sql.rfs(60, salt="'score0'", x="0"),
    "v1 AS (SELECT device % 10000 AS device, key, sum(est) AS v FROM e0 GROUP BY 1, 2)",
    sql.rfs(100, "v1", salt="'score1'", x="1"),
    "v2 AS (SELECT device % 100 AS device, key, sum(est) AS v FROM e1 GROUP BY 1, 2)",
    sql.rfs(200, "v2", salt="'score2'", x="2"),
)


@query(sql.with_(*_NATURAL) + "SELECT key, round(sum(est), 2) AS est, count(*) AS n_contrib FROM e2 GROUP BY key")
def tree_natural_revenue(spark: SparkSession, d: str) -> DataFrame:
    """Supplier, nation, region, root: the device code carries its ancestors."""
    rows = V.revenue_rows(spark, d)
    code = (F.col("l_suppkey") * 10000 + F.col("nation") * 100 + F.col("region")).cast("long")
    v = V.build_vectors(rows, code, F.col("l_partkey"), F.col("l_quantity"))
    out, _ = hierarchy.tree_aggregate(v, [F.col("device") % 10000, F.col("device") % 100], [60, 100, 200])
    return rounded(out.select("key", "est", "n_contrib"), 2, "est")


@query("SELECT n_regionkey AS region, s_nationkey AS nation, l_suppkey AS supplier, round(sum(l_quantity), 1) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, s_nationkey, l_suppkey)")
def tree_exact_rollup(spark: SparkSession, d: str) -> DataFrame:
    rows = V.revenue_rows(spark, d).withColumnRenamed("l_suppkey", "supplier")
    return rows.rollup("region", "nation", "supplier").agg(F.round(F.sum("l_quantity"), 1).alias("quantity"))

