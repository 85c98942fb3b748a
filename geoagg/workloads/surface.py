"""Federated, streaming and relational queries."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from geoagg.functions.rng import u52
from geoagg.operators import baselines, central, federated, metrics, ranked, training
from geoagg.sources import vectors as V
from geoagg.sources.scratch import scratch_path, written
from geoagg.sources.tables import load_table
from geoagg.streaming import ranked_stream
from geoagg.workloads import ORACLES, query, rounded, sql
from geoagg.workloads.comparison import errors_by_scheme, greedy_sql, iceberg_sql, topk_sql
from geoagg.workloads.core import PK, PN

# --- federated ------------------------------------------------------------------------

WORKERS, LABELS = 20, 10
_IID = f"CAST(floor({sql.u(chr(39) + 'place' + chr(39), 'vec_id')} * {WORKERS}) AS BIGINT)"
_NONIID = f"CASE WHEN {sql.u(chr(39) + 'part' + chr(39), 'vec_id')} < 0.8 THEN CAST(label + {LABELS} * floor({sql.u(chr(39) + 'home' + chr(39), 'vec_id')} * {WORKERS // LABELS}) AS BIGINT) ELSE {_IID} END"


def samples(spark: SparkSession, d: str, scheme: str) -> DataFrame:
    e = load_table(spark, d, "embeddings").select("vec_id", "label", F.col("embedding").alias("x"))
    return e.withColumn("device", federated.place_samples(F.col("vec_id"), F.col("label"), WORKERS, LABELS, scheme))


@query(f"SELECT device, label, count(*) AS n FROM (SELECT {_NONIID} AS device, label FROM embeddings) GROUP BY 1, 2")
def fed_placement_noniid(spark: SparkSession, d: str) -> DataFrame:
    return samples(spark, d, "non-iid").groupBy("device", "label").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT device, count(*) AS n FROM (SELECT {_IID} AS device FROM embeddings) GROUP BY 1")
def fed_placement_iid(spark: SparkSession, d: str) -> DataFrame:
    return samples(spark, d, "iid").groupBy("device").agg(F.count(F.lit(1)).alias("n"))


@query(" UNION ALL ".join(f"SELECT {r} AS round, i AS device FROM (SELECT i FROM range(200) t(i) ORDER BY {sql.u(chr(39) + 'pick' + chr(39), r, 'i')}, i LIMIT 10)" for r in range(3)))
def fed_participants(spark: SparkSession, d: str) -> DataFrame:  # noqa: ARG001
    out = None
    for r in range(3):
        one = federated.choose_participants(spark, 200, 0.05, r).select(F.lit(r).alias("round"), "device")
        out = one if out is None else out.union(one)
    return out


_GRAD = (
    f"sm AS (SELECT {_NONIID} AS device, label, embedding FROM embeddings)",
    "sx AS (SELECT device, label, unnest(range(len(embedding))) AS dim, CAST(unnest(embedding) AS DOUBLE) AS x FROM sm)",
    "v AS (SELECT device, c * 1000 + dim AS key, avg((0.1 - CASE WHEN label = c THEN 1 ELSE 0 END) * x) AS v FROM sx, range(10) t(c) GROUP BY 1, 2)",
    "w AS (SELECT device, CAST(count(*) AS DOUBLE) AS weight FROM sm GROUP BY 1)",
)
_MEAN = "SELECT key, round(sum(weight * est) / (SELECT sum(weight) FROM w WHERE device IN (SELECT device FROM {0})), 6) + 0.0 AS est FROM {0} JOIN w USING (device) GROUP BY key"


def round_zero(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    s = samples(spark, d, "non-iid")
    return federated.gradient_at_zero(s, LABELS), federated.data_volumes(s)


def mean_of(entries: DataFrame, weights: DataFrame) -> DataFrame:
    total = entries.select("device").distinct().join(weights, "device").agg(F.sum("weight").alias("total"))
    sums = entries.join(weights, "device").groupBy("key").agg(F.sum(F.col("weight") * F.col("est")).alias("s"))
    return sums.crossJoin(F.broadcast(total)).select("key", F.round(F.col("s") / F.col("total"), 6).alias("est"))


@query(sql.with_(*_GRAD, "e AS (SELECT device, key, v AS est FROM v)") + _MEAN.format("e"))
def fed_round0_exact(spark: SparkSession, d: str) -> DataFrame:
    g, w = round_zero(spark, d)
    return mean_of(g.withColumn("est", F.col("v")), w)


@query(sql.with_(*_GRAD, sql.rfs(64)) + _MEAN.format("e"))
def fed_round0_rfs(spark: SparkSession, d: str) -> DataFrame:
    g, w = round_zero(spark, d)
    return mean_of(ranked.ranked_fixed_size(g, 64), w)


@query(sql.with_(*_GRAD, topk_sql(64)) + _MEAN.format("tk"))
def fed_round0_topk(spark: SparkSession, d: str) -> DataFrame:
    g, w = round_zero(spark, d)
    return mean_of(baselines.topk_encode(g, 64), w)


@query(sql.with_(*_GRAD, greedy_sql(64)) + _MEAN.format("gr"))
def fed_round0_magnitude(spark: SparkSession, d: str) -> DataFrame:
    g, w = round_zero(spark, d)
    return mean_of(baselines.magnitude_poisson(g, 64), w)


@query(
    sql.with_(*_GRAD, topk_sql(64), "left1 AS (SELECT device, key, v FROM v ANTI JOIN tk USING (device, key))", "v2 AS (SELECT device, key, sum(v) AS v FROM (SELECT device, key, v FROM v UNION ALL SELECT device, key, v FROM left1) GROUP BY 1, 2)", topk_sql(64, "v2", "2"))
    + "SELECT device, key, round(est, 6) + 0.0 AS est FROM tk2"
)
def fed_topk_error_memory(spark: SparkSession, d: str) -> DataFrame:
    """Second of two equal rounds: what the first left unsent is added."""
    g, _ = round_zero(spark, d)
    g = written(g, "gradients")
    empty = g.limit(0)
    _, rest = baselines.topk_with_memory(g, empty, 64)
    sent, _ = baselines.topk_with_memory(g, rest, 64)
    return rounded(sent.select("device", "key", "est"), 6, "est")


SKETCH = 128


def _cells(v: str, out: str) -> str:
    b = sql.h("'bkt'", "n", "key") + f" % {SKETCH}"
    s = f"CASE WHEN {sql.u(chr(39) + 'sgn' + chr(39), 'n', 'key')} < 0.5 THEN 1.0 ELSE -1.0 END"
    return f'{out} AS (SELECT n AS "row", {b} AS bucket, sum({s} * v) AS cell FROM {v}, range(3) t(n) GROUP BY 1, 2)'


_B, _S = sql.h("'bkt'", "n", "key") + f" % {SKETCH}", f"CASE WHEN {sql.u(chr(39) + 'sgn' + chr(39), 'n', 'key')} < 0.5 THEN 1.0 ELSE -1.0 END"


@query(sql.with_(*_GRAD, "vm AS (SELECT key, avg(v) AS v FROM v GROUP BY key)", _cells("vm", "cs"), f'ck AS (SELECT key, {_S} * coalesce(cell, 0) AS one FROM vm, range(3) t(n) LEFT JOIN cs ON cs."row" = n AND cs.bucket = {_B})') + "SELECT key, round(median(one), 6) + 0.0 AS est FROM ck GROUP BY key ORDER BY abs(median(one)) DESC, key LIMIT 32")
def fed_sketched_server_step(spark: SparkSession, d: str) -> DataFrame:
    """First update of the sketched server for the mean gradient."""
    g, _ = round_zero(spark, d)
    mean = g.groupBy("key").agg(F.avg("v").alias("v")).withColumn("device", F.lit(0))
    server = baselines.SketchedServer(mean, SKETCH, 32)
    return rounded(server.step(baselines.count_sketch_encode(mean, SKETCH)), 6, "est")


@query(sql.with_(sql.TOKENS, "v AS (SELECT source AS device, word AS key, CAST(count(*) AS DOUBLE) AS v FROM tw JOIN documents USING (doc_id) GROUP BY 1, 2)", sql.rfs(100)) + "SELECT device, key, round(est, 4) AS est FROM e")
def fed_source_partition_words(spark: SparkSession, d: str) -> DataFrame:
    """Natural partition: one device a source."""
    docs = load_table(spark, d, "documents")
    w = V.words(docs).join(docs.select("doc_id", "source"), "doc_id")
    v = V.build_vectors(w, F.col("source"), F.col("word"))
    return rounded(ranked.ranked_fixed_size(v, 100).select("device", "key", "est"), 4, "est")


# One round at given weights, which SQL can follow: logits, softmax, gradient, sample, mean.
_LOGIT = (
    f"sm AS (SELECT vec_id, {_NONIID} AS device, label, embedding FROM embeddings)",
    "sx AS (SELECT vec_id, device, label, unnest(range(len(embedding))) AS dim, CAST(unnest(embedding) AS DOUBLE) AS x FROM sm)",
    f"wt AS (SELECT c, dim, ({sql.u(chr(39) + 'weight' + chr(39), 'c', 'dim')} - 0.5) * 0.4 AS w FROM range(10) t(c), range(64) s(dim))",
    "lg AS (SELECT vec_id, c, sum(x * w) AS z FROM sx JOIN wt USING (dim) GROUP BY 1, 2)",
    "pr AS (SELECT vec_id, c, exp(z) / sum(exp(z)) OVER (PARTITION BY vec_id) AS p FROM lg)",
    "v AS (SELECT device, c * 64 + dim AS key, avg((p - CASE WHEN label = c THEN 1 ELSE 0 END) * x) AS v FROM sx JOIN pr USING (vec_id) GROUP BY 1, 2)",
    "w AS (SELECT device, CAST(count(*) AS DOUBLE) AS weight FROM sm GROUP BY 1)",
)


def round_at_weights(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    s = samples(spark, d, "non-iid")
    weights = np.zeros((1, LABELS, 64))
    grid = spark.range(LABELS).withColumnRenamed("id", "c").crossJoin(spark.range(64).withColumnRenamed("id", "dim"))
    for r in grid.withColumn("w", (u52(7, "weight", F.col("c"), F.col("dim")) - 0.5) * 0.4).collect():
        weights[0, r.c, r.dim] = r.w
    sparse = s.select("device", F.lit(1.0).alias("weight"), "label", F.sequence(F.lit(0), F.size("x") - 1).alias("cells"), F.transform("x", lambda e: e.cast("double")).alias("values"))
    return training.gradients(sparse, weights).select(F.col("worker").alias("device"), "key", "v"), federated.data_volumes(s)


@query(sql.with_(*_LOGIT, "e AS (SELECT device, key, v AS est FROM v)") + _MEAN.format("e"))
def fed_round_exact(spark: SparkSession, d: str) -> DataFrame:
    """A round at weights other than zero, uncompressed."""
    g, w = round_at_weights(spark, d)
    return mean_of(g.withColumn("est", F.col("v")), w)


@query(sql.with_(*_LOGIT, sql.rfs(64)) + _MEAN.format("e"))
def fed_round_rfs(spark: SparkSession, d: str) -> DataFrame:
    """A round at weights other than zero, with ranked samples."""
    g, w = round_at_weights(spark, d)
    return mean_of(ranked.ranked_fixed_size(g, 64), w)


#: Placements: many workers of which few are drawn, more and fewer still, and a cluster that always takes part.
SETTINGS = {
    "small": training.Setting(workers=200, share=0.05, batch=50, placement="non-iid"),
    "large": training.Setting(workers=2000, share=0.01, batch=25, placement="non-iid"),
    "distributed": training.Setting(workers=10, share=1.0, batch=50, placement="iid"),
    "natural": training.Setting(workers=20, share=0.5, batch=50, placement="natural", classes=2),
}
REPORT = "scheme string, ratio int, round int, loss double, accuracy double"


def training_samples(spark: SparkSession, d: str, setting: training.Setting) -> DataFrame:
    """Documents as hashed words; labels are languages, or quality where the worker is the source."""
    docs = load_table(spark, d, "documents")
    x = federated.hashed_words(docs, setting.cells)
    if setting.placement == "natural":
        rated = load_table(spark, d, "labels").select("doc_id", F.col("quality").cast("long").alias("label"))
        return x.join(docs.select("doc_id", F.col("source").alias("pool")), "doc_id").join(rated, "doc_id")
    label = F.when(F.col("lang") == "en", 0).when(F.col("lang") == "fr", 1).when(F.col("lang") == "de", 2).otherwise(3).cast("long")
    return x.join(docs.select("doc_id", label.alias("label")), "doc_id").withColumn("pool", F.col("label"))


for _name, _setting in SETTINGS.items():

    @query(name=f"fed_train_{_name}")
    def _train(spark: SparkSession, d: str, setting: training.Setting = _setting) -> DataFrame:
        """Held-out loss and accuracy by scheme, ratio and round."""
        return spark.createDataFrame(training.train(training_samples(spark, d, setting), setting), REPORT)


@query()
def fed_accuracy_lost(spark: SparkSession, d: str) -> DataFrame:
    """Accuracy lost and loss added by each scheme against exact rounds, averaged over the ratios."""
    setting = SETTINGS["distributed"]
    return training.lost(spark.createDataFrame(training.train(training_samples(spark, d, setting), setting), REPORT))


# --- streaming ------------------------------------------------------------------------


def event_stream(spark: SparkSession, d: str) -> DataFrame:
    return spark.readStream.schema(load_table(spark, d, "events").schema).parquet(f"{d}/events.parquet*")


_CLOSED = "SELECT epoch(date_trunc('day', ts)) AS day, event_type AS device, user_id AS key, sum(value) AS v FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2, 3"


def daily(spark: SparkSession, d: str) -> DataFrame:
    s = ranked_stream.windowed_vectors(event_stream(spark, d), F.col("event_type"), F.col("user_id"), F.col("value"))
    at = scratch_path(spark, "stream")
    return ranked_stream.run_to_table(s, f"{at}/rows", f"{at}/checkpoint")


@query(f"SELECT CAST(day AS BIGINT) AS day, device, key, round(v, 3) AS v FROM ({_CLOSED})")
def stream_window_sums(spark: SparkSession, d: str) -> DataFrame:
    out = daily(spark, d)
    return out.select(F.col("start").cast("long").alias("day"), "device", "key", F.round("v", 3).alias("v"))


@query(sql.with_(f"v0 AS ({_CLOSED})", "v AS (SELECT CAST(day AS BIGINT) || '|' || device AS device, key, v, CAST(day AS BIGINT) AS day FROM v0)", sql.rfs(20)) + "SELECT CAST(split_part(device, '|', 1) AS BIGINT) AS day, split_part(device, '|', 2) AS device, key, round(est, 3) AS est FROM e")
def stream_rfs_events_daily(spark: SparkSession, d: str) -> DataFrame:
    out = ranked_stream.select_windows(daily(spark, d), 20)
    return out.select(F.col("start").cast("long").alias("day"), "device", "key", F.round("est", 3).alias("est"))


@query(ORACLES["stream_rfs_events_daily"])
def stream_rfs_stateful_daily(spark: SparkSession, d: str) -> DataFrame:
    """The same rows from the stateful operator: K + 1 values of state a window and device."""
    name = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        s = ranked_stream.windowed_vectors(event_stream(spark, d), F.col("event_type"), F.col("user_id"), F.col("value"))
        at = scratch_path(spark, "stateful")
        out = ranked_stream.run_to_table(ranked_stream.ranked_fixed_size_stream(s, 20), f"{at}/rows", f"{at}/checkpoint")
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)
    return out.select(F.col("start").cast("long").alias("day"), "device", F.col("key").cast("long").alias("key"), F.round("est", 3).alias("est"))


@query("""WITH a AS (SELECT user_id, ts, value, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a)
SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n, round(sum(value), 3) AS total FROM b GROUP BY user_id, s""")
def stream_session_users(spark: SparkSession, d: str) -> DataFrame:
    """Sessions as a batch of the streaming plan (the stream emits the closed ones)."""
    s = ranked_stream.sessions(load_table(spark, d, "events"))
    return s.select("user_id", F.col("start").cast("long").alias("start"), "n", F.round("total", 3).alias("total"))


# --- relational surface ---------------------------------------------------------------

_P = (sql.parts(PN), sql.rfs(PK), sql.comb())


def part_sums(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    v = written(V.part_vectors(spark, d, PN), "vectors")
    e = ranked.ranked_fixed_size(v, PK)
    return v, e, central.combine(e, ranked.headers(e))


@query("""WITH b AS (SELECT user_id, ts, event_id, CASE WHEN event_id % 7 = 0 THEN 10 + event_id % 50 END AS k FROM events)
SELECT event_id, last_value(k IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM b""")
def rel_asof_budget(spark: SparkSession, d: str) -> DataFrame:
    """Latest budget of a user before each event: as-of by a window over the union in time order."""
    e = load_table(spark, d, "events").select("user_id", "ts", "event_id", F.when(F.col("event_id") % 7 == 0, 10 + F.col("event_id") % 50).alias("k"))
    by = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return e.select("event_id", F.last("k", ignorenulls=True).over(by).alias("k"))


@query("""WITH r AS (SELECT DISTINCT CAST(date_trunc('month', l_shipdate) AS TIMESTAMP) AS m FROM lineitem)
SELECT CAST(epoch(m) AS BIGINT) AS start, count(*) AS n, CAST(sum(l_quantity) AS DOUBLE) AS quantity FROM lineitem JOIN r ON l_shipdate >= m AND l_shipdate < m + INTERVAL 10 DAY GROUP BY m""")
def rel_range_window_join(spark: SparkSession, d: str) -> DataFrame:
    """Rows within the first ten days of a month: a range join with an equi key of bins."""
    rows = load_table(spark, d, "lineitem").select(F.col("l_shipdate").cast("timestamp").alias("ts"), "l_quantity")
    spans = rows.select(F.date_trunc("month", "ts").alias("start")).distinct().withColumn("end", F.col("start") + F.expr("INTERVAL 10 DAYS"))
    bins = spans.withColumn("bin", F.explode(F.sequence(F.to_date("start"), F.to_date("end"))))
    met = rows.withColumn("bin", F.to_date("ts")).join(bins, "bin").where((F.col("ts") >= F.col("start")) & (F.col("ts") < F.col("end")))
    return met.groupBy(F.col("start").cast("long").alias("start")).agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("quantity"))


_TOPS = "a AS (SELECT key FROM (SELECT key, sum(v) AS t FROM v GROUP BY key) ORDER BY t DESC, key LIMIT 100), bt AS (SELECT key FROM g ORDER BY est DESC, key LIMIT 100)"


def tops(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    v, _, g = part_sums(spark, d)
    return central.state_topk(central.exact_aggregate(v), 100).select("key"), central.state_topk(g, 100).select("key")


@query(sql.with_(*_P, _TOPS) + "SELECT key FROM a SEMI JOIN g USING (key)")
def rel_semi_missed_keys(spark: SparkSession, d: str) -> DataFrame:
    v, _, g = part_sums(spark, d)
    return central.state_topk(central.exact_aggregate(v), 100).select("key").join(g, "key", "left_semi")


@query(sql.with_(*_P) + "SELECT DISTINCT key FROM v ANTI JOIN g USING (key)")
def rel_anti_never_sampled(spark: SparkSession, d: str) -> DataFrame:
    v, _, g = part_sums(spark, d)
    return v.select("key").distinct().join(g, "key", "left_anti")


@query(sql.with_(*_P) + "SELECT key, t.truth, round(coalesce(est, 0), 4) AS est, round(coalesce(est, 0) - truth, 4) + 0.0 AS err FROM (SELECT key, sum(v) AS truth FROM v GROUP BY key) t FULL JOIN g USING (key)")
def rel_full_outer_truth(spark: SparkSession, d: str) -> DataFrame:
    v, _, g = part_sums(spark, d)
    return rounded(metrics.errors(central.exact_aggregate(v), g), 4, "est", "err")


@query(sql.with_(*_P, _TOPS) + "SELECT key FROM a INTERSECT SELECT key FROM bt")
def rel_intersect_topsets(spark: SparkSession, d: str) -> DataFrame:
    a, b = tops(spark, d)
    return a.intersect(b)


@query(sql.with_(*_P, _TOPS) + "SELECT key FROM bt EXCEPT SELECT key FROM a")
def rel_except_topsets(spark: SparkSession, d: str) -> DataFrame:
    a, b = tops(spark, d)
    return b.subtract(a)


@query(sql.with_(sql.parts(PN), sql.rfs(PK)) + "SELECT device, key, round(est, 4) AS est FROM e")
def rel_union_merge_summaries(spark: SparkSession, d: str) -> DataFrame:
    """Partial selections over even and odd keys merge into the whole one."""
    s = ranked.with_score(V.part_vectors(spark, d, PN))
    one, two = (ranked.best(s.where(F.col("key") % 2 == p), PK) for p in (0, 1))
    top = ranked.merge_ranked(one.drop("k"), two.drop("k"), PK)
    return rounded(ranked.finish(top).select("device", "key", "est"), 4, "est")


def _pivot_sql() -> str:
    blocks, parts = [sql.parts(PN), "t AS (SELECT key, sum(v) AS truth FROM v GROUP BY key)"], []
    for k in (20, 50):
        blocks += [sql.rfs(k, x=str(k)), topk_sql(k, x=str(k)), iceberg_sql(k, x=str(k))]
        for scheme, e in (("rfs", f"e{k}"), ("topk", f"tk{k}"), ("iceberg", f"ib{k}")):
            parts.append(f"SELECT '{scheme}' AS scheme, {k} AS k, avg(abs(coalesce(est, 0) - truth)) AS mae FROM t LEFT JOIN (SELECT key, sum(est) AS est FROM {e} GROUP BY key) USING (key)")
    return sql.with_(*blocks) + "SELECT scheme, round(max(CASE WHEN k = 20 THEN mae END), 4) AS k20, round(max(CASE WHEN k = 50 THEN mae END), 4) AS k50 FROM (" + " UNION ALL ".join(parts) + ") GROUP BY scheme"


@query(_pivot_sql())
def rel_pivot_scheme_ratio(spark: SparkSession, d: str) -> DataFrame:
    v = written(V.part_vectors(spark, d, PN), "vectors")
    out = None
    for k in (20, 50):
        one = errors_by_scheme(v, k, ("rfs", "topk", "iceberg")).select("scheme", F.lit(f"k{k}").alias("k"), F.abs("err").alias("err"))
        out = one if out is None else out.union(one)
    return rounded(out.groupBy("scheme").pivot("k", ["k20", "k50"]).agg(F.avg("err")), 4, "k20", "k50")


@query("SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 1) AS quantity, count(*) AS n, grouping(l_returnflag) AS g FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus), ())")
def rel_grouping_sets_revenue(spark: SparkSession, d: str) -> DataFrame:
    load_table(spark, d, "lineitem").createOrReplaceTempView("geoagg_lineitem")
    return spark.sql("SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 1) AS quantity, count(*) AS n, CAST(grouping(l_returnflag) AS BIGINT) AS g FROM geoagg_lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus), ())")


@query("SELECT event_type AS device, CAST(json_extract(props, '$.k') AS BIGINT) AS key, CAST(count(*) AS DOUBLE) AS v FROM events GROUP BY 1, 2")
def rel_json_props_vectors(spark: SparkSession, d: str) -> DataFrame:
    e = load_table(spark, d, "events").withColumn("p", F.from_json("props", "k long"))
    return V.build_vectors(e, F.col("event_type"), F.col("p.k"))


@query(sql.with_(sql.events()) + "SELECT device, key, v * 2 AS v FROM v")
def rel_map_vectors(spark: SparkSession, d: str) -> DataFrame:
    maps = V.map_vectors(V.event_vectors(spark, d))
    return V.from_map(maps.withColumn("vector", F.transform_values("vector", lambda _, v: v * 2)))


@query("""WITH m AS (SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, sum(o_totalprice) AS s, count(*) AS n FROM orders GROUP BY 1, 2)
SELECT CAST(y AS INTEGER) AS y, CAST(m AS INTEGER) AS m, n, CAST(sum(n) OVER (ORDER BY y, m ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS n3, n - lag(n) OVER (ORDER BY y, m) AS change, round(s, 1) AS total FROM m""")
def rel_date_windows(spark: SparkSession, d: str) -> DataFrame:
    o = load_table(spark, d, "orders")
    m = o.groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.sum("o_totalprice").alias("s"), F.count(F.lit(1)).alias("n"))
    by = W.orderBy("y", "m")  # one row a month
    return m.select("y", "m", "n", F.sum("n").over(by.rowsBetween(-2, 0)).alias("n3"), (F.col("n") - F.lag("n").over(by)).alias("change"), F.round("s", 1).alias("total"))


@query("SELECT regexp_extract(url, '://[^/?#]+/([^/?#]*)', 1) AS device, regexp_extract(url, '://([^/?#]+)', 1) AS key, CAST(count(*) AS DOUBLE) AS v FROM pages GROUP BY 1, 2")
def rel_host_access_counts(spark: SparkSession, d: str) -> DataFrame:
    return V.host_vectors(spark, d)


@query("SELECT role AS device, turn AS key, CAST(count(*) AS DOUBLE) AS v FROM conversations GROUP BY 1, 2")
def rel_conversation_state(spark: SparkSession, d: str) -> DataFrame:
    return V.build_vectors(load_table(spark, d, "conversations"), F.col("role"), F.col("turn"))


@query(sql.with_(sql.TOKENS, "bw AS (SELECT DISTINCT lower(w) AS word FROM (SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) AS w FROM benchmark))") + "SELECT word, count(*) AS n FROM tw SEMI JOIN bw USING (word) GROUP BY word")
def rel_benchmark_vocabulary(spark: SparkSession, d: str) -> DataFrame:
    b = load_table(spark, d, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    known = V.words(b).select("word").distinct()
    return V.words(load_table(spark, d, "documents")).join(known, "word", "left_semi").groupBy("word").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT doc_id, CAST(ntile(10) OVER (ORDER BY n_chars, doc_id) AS INTEGER) AS decile FROM documents", name="rel_ntile_documents")
def _ntile(spark: SparkSession, d: str) -> DataFrame:
    """Deciles by length from ranks within quantile ranges, so no single task sorts all rows."""
    docs = load_table(spark, d, "documents").select("doc_id", "n_chars")
    ordered = written(docs.repartitionByRange("n_chars", "doc_id").withColumn("part", F.spark_partition_id()), "ranges")
    sizes = ordered.groupBy("part").agg(F.count(F.lit(1)).alias("size"))
    before = sizes.withColumn("before", F.coalesce(F.sum("size").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    total = sizes.agg(F.sum("size").alias("total"))
    rn = F.row_number().over(W.partitionBy("part").orderBy("n_chars", "doc_id"))
    x = ordered.withColumn("rn", rn).join(F.broadcast(before), "part").crossJoin(F.broadcast(total)).withColumn("place", F.col("before") + F.col("rn") - 1)
    big, extra = F.floor(F.col("total") / 10) + 1, F.col("total") % 10
    decile = F.when(F.col("place") < big * extra, F.floor(F.col("place") / big)).otherwise(extra + F.floor((F.col("place") - big * extra) / (big - 1)))
    return x.select("doc_id", (decile + 1).cast("int").alias("decile"))

