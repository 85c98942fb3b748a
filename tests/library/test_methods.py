"""Worked examples, exact invariants, statistics, plans and streams."""

from __future__ import annotations

import math

import pytest
from pyspark.sql import functions as F

from geoagg.functions.rng import fast, u52
from geoagg.functions.scores import inclusion, register_sql
from geoagg.operators import baselines, central, federated, hierarchy, metrics, poisson, ranked, theory
from geoagg.plans.planner import plan_text
from geoagg.plans.schemes import SCHEMES, Engine, estimates
from geoagg.registry import QUERIES
from geoagg.sources import tables
from geoagg.sources import vectors as V
from geoagg.streaming import ranked_stream

EXAMPLE = [(0, "1", 4.52), (0, "2", 3.13), (0, "3", 0.89), (0, "4", 0.66), (0, "5", 0.31), (0, "6", 0.16)]


def vec(spark, rows):
    return tables.vector_from_list(spark, rows)


def heavy(spark, n=300, devices=2):
    """Heavy-tailed vectors: v = 1000 / rank, negative for odd keys."""
    r = spark.range(1, n + 1)
    v = r.select(F.col("id").cast("string").alias("key"), (F.lit(1000.0) / F.col("id") * F.when(F.col("id") % 2 == 0, 1).otherwise(-1)).alias("v"))
    return spark.range(devices).select(F.col("id").alias("device")).crossJoin(v)


def test_worked_example_of_the_poisson_sampler(spark):
    v = vec(spark, EXAMPLE)
    for method in ("bisect", "multisection", "histogram"):
        assert poisson.solve_c(v, 3, method).first().c == pytest.approx(0.67207, abs=1e-5)
    p = {r.key: r.p for r in poisson.with_probability(v, poisson.solve_c(v, 3)).collect()}
    assert [round(p[str(k)], 3) for k in range(1, 7)] == [0.968, 0.936, 0.541, 0.393, 0.125, 0.037]
    assert sum(p.values()) == pytest.approx(3)


def test_worked_example_of_the_ranked_sampler(spark):
    rows = [(0, k, v, u) for (_, k, v), u in zip(EXAMPLE, [0.80, 0.49, 0.68, 0.16, 0.29, 0.74], strict=True)]
    df = spark.createDataFrame(rows, "device long, key string, v double, u double").withColumn("score", (1 / F.col("u") - 1) * F.col("v") ** 2)
    out = {r.key: r for r in ranked.finish(ranked.best(df, 3)).collect()}
    assert set(out) == {"1", "2", "4"}
    assert out["1"].c == pytest.approx(0.3728, abs=1e-4)
    assert [round(out[k].est, 3) for k in "124"] == [4.602, 3.249, 1.225]


@pytest.mark.parametrize("strategy", ["window", "threshold", "array", "arrow"])
@pytest.mark.parametrize("k", [1, 7, 299, 300, 5000])
def test_strategies_agree(spark, strategy, k):
    v = heavy(spark)
    a = sorted((r.device, r.key, r.c, r.est) for r in ranked.ranked_fixed_size(v, k, strategy=strategy).collect())
    b = sorted((r.device, r.key, r.c, r.est) for r in ranked.ranked_fixed_size(v.repartition(7), k, strategy="window").collect())
    assert a == b
    assert len(a) == 2 * min(k, 300)


def test_invariants_of_a_sample(spark):
    v = heavy(spark).persist()
    e = ranked.ranked_fixed_size(v, 20).persist()
    scored = {(r.device, r.key): r.score for r in ranked.with_score(v).collect()}
    kept = {(r.device, r.key) for r in e.collect()}
    c = {r.device: r.c for r in ranked.headers(e).collect()}
    for key, score in scored.items():
        assert (score > c[key[0]]) == (key in kept)
    for r in e.collect():
        assert r.est * r.v > 0
        assert r.est * r.v * r.v / (r.v * r.v + r.c) == pytest.approx(r.v)
        assert r.c <= r.c_bar


def test_everything_fits_the_budget(spark):
    v = heavy(spark, 10)
    for name in ("rfs", "evp", "topk", "magnitude", "uniform"):
        e = SCHEMES[name](v, 10)
        assert e.count() == 20
        assert all(r.est == pytest.approx(r.v) for r in e.collect())


def test_edges(spark):
    rows = [(0, "a", 0.0), (0, "b", None), (0, "c", float("nan")), (0, "d", 1.0), (1, "a", -2.0), (1, "b", 2.0), (1, "c", 2.0), (2, "z", 0.0)]
    e = ranked.ranked_fixed_size(vec(spark, rows), 2)
    sizes = {r.device: r.sent for r in metrics.sent_entries(e).collect()}
    assert sizes == {0: 1, 1: 2}
    assert ranked.ranked_fixed_size(vec(spark, []), 2).count() == 0
    assert poisson.solve_c(vec(spark, rows), 2).where("device = 0").first().c == 0


def test_bracket_holds_the_constant(spark):
    v = heavy(spark)
    b = poisson.c_bracket(v, 40).join(poisson.solve_c(v, 40), "device").first()
    assert b.lo <= b.c <= b.hi
    c = poisson.solve_c(v, 40)
    total = poisson.with_probability(v, c).groupBy("device").agg(F.sum("p").alias("s")).first().s
    assert total == pytest.approx(40, rel=1e-9)


def test_prefixes_are_summaries(spark):
    v = heavy(spark)
    r = ranked.rank_all(v).persist()
    for k in (5, 50):
        a = sorted((x.device, x.key, x.est) for x in ranked.cut_prefix(r, k).collect())
        b = sorted((x.device, x.key, x.est) for x in ranked.ranked_fixed_size(v, k).collect())
        assert a == b


def test_unbiased_and_bounded(spark):
    """Means over seeds within four standard errors; variance near the mean constant."""
    v = heavy(spark, 40, 1).persist()
    seeds = 600
    reps = theory.replicates(v, 12, seeds).persist()
    truth = {r.key: r.v for r in v.collect()}
    stat = reps.groupBy("key").agg(F.sum("est").alias("s"), F.sum(F.col("est") * F.col("est")).alias("q"))
    c = reps.select("seed", "c").distinct().agg(F.avg("c")).first()[0]
    for r in stat.collect():
        mean, second = r.s / seeds, r.q / seeds
        var = max(second - mean * mean, 1e-9)
        assert abs(mean - truth[r.key]) < 4 * math.sqrt(var / seeds) + 1e-9
        assert var < 2 * c


def test_closed_forms_for_equal_values(spark):
    v = spark.range(100).select(F.lit(0).cast("long").alias("device"), F.col("id").cast("string").alias("key"), F.lit(1.0).alias("v"))
    c = theory.replicates(v, 20, 400).select("seed", "c").distinct().agg(F.avg("c")).first()[0]
    evp, rfs = theory.equal_values_variance(100, 20)
    assert poisson.solve_c(v, 20).first().c == pytest.approx(evp, rel=1e-6)
    assert c == pytest.approx(rfs, rel=0.08)
    assert theory.equal_values_variance(100, 20)[1] < theory.equal_values_variance(100, 19)[0]


def test_inversion_probability(spark):
    r = spark.range(200_000).select(u52(1, F.col("id")).alias("a"), u52(2, F.col("id")).alias("b"))
    for rho in (1.5, 2.0, 4.0):
        seen = r.agg(F.avg(((1 / F.col("b") - 1) > rho * rho * (1 / F.col("a") - 1)).cast("double"))).first()[0]
        assert seen == pytest.approx(theory.inversion_probability(rho), abs=0.005)
    assert theory.inversion_probability(1.0) == 0.5


def test_error_growth_and_broken_independence(spark):
    """Independent devices cancel; one uniform a key for all devices does not."""
    base = spark.range(1, 101).select(F.col("id").cast("string").alias("key"), (10.0 + F.col("id") % 7).alias("v"))
    out = {}
    for shared in (False, True):
        report = []
        for n in (8, 32, 128):
            v = base.crossJoin(spark.range(n).withColumnRenamed("id", "device"))
            e = theory.replicates(v, 25, 8, shared).groupBy("seed", "key").agg(F.sum("est").alias("est"))
            full = base.crossJoin(spark.range(8).withColumnRenamed("id", "seed")).join(e, ["seed", "key"], "left")
            rmse = full.agg(F.sqrt(F.avg((F.coalesce("est", F.lit(0.0)) - n * F.col("v")) ** 2))).first()[0]
            report.append(("x", n, rmse))
        out[shared] = metrics.growth_exponent(spark.createDataFrame(report, "scheme string, n int, rmse double")).first().exponent
    assert out[False] == pytest.approx(0.5, abs=0.12)
    assert out[True] == pytest.approx(1.0, abs=0.12)


def test_sketch_is_worst_and_suppression_helps(spark):
    v = V.token_vectors(spark, tables_dir(), 10).persist()
    truth = central.exact_aggregate(v)
    mae = {n: metrics.rmse_mae(truth, estimates(n, v, 30)).first().mae for n in ("rfs", "rfs_os", "topk", "iceberg", "count_sketch")}
    assert mae["count_sketch"] == max(mae.values())
    assert mae["rfs_os"] <= mae["rfs"]


def tables_dir() -> str:
    return "/root/testdata/sf0.001"


def test_tree_is_unbiased_and_bounded(spark):
    v = heavy(spark, 60, 8).persist()
    truth = {r.key: r.est for r in central.exact_aggregate(v).collect()}
    sums, n = {}, 30
    for seed in range(n):
        out, _ = hierarchy.tree_aggregate(v, [F.floor(F.col("device") / 4)], [30, 40], seed=seed)
        for r in out.collect():
            sums.setdefault(r.key, []).append((r.est, r.var_bound))
    bad = 0
    for key, t in truth.items():
        got = [e for e, _ in sums.get(key, [])] + [0.0] * (n - len(sums.get(key, [])))
        mean = sum(got) / n
        sd = math.sqrt(sum((g - mean) ** 2 for g in got) / (n - 1) / n)
        bad += abs(mean - t) > 4 * sd + 1e-6
    assert bad <= 2


def test_ratio_one_is_exact_in_a_federated_round(spark):
    s = tables.load_table(spark, tables_dir(), "embeddings").select("vec_id", "label", F.col("embedding").alias("x"))
    s = s.withColumn("device", federated.place_samples(F.col("vec_id"), F.col("label"), 10, 10))
    g, w = federated.gradient_at_zero(s, 10), federated.data_volumes(s)
    e = ranked.ranked_fixed_size(g, 100_000)
    a = {r.key: r.est for r in central.combine(e, ranked.headers(e), weights=w).collect()}
    b = {r.key: r.est for r in central.combine(g.withColumn("est", F.col("v")), ranked.headers(e), weights=w).collect()}
    assert a == pytest.approx(b, abs=1e-9)


def test_training_learns_with_every_scheme(spark):
    from geoagg.operators import training
    from geoagg.workloads.surface import REPORT, training_samples

    setting = training.Setting(workers=40, share=0.2, batch=40, placement="non-iid", rounds=3, cells=64, ratios=(2, 10))
    report = training.train(training_samples(spark, tables_dir(), setting), setting)
    assert len(report) == 3 * 9 and {(s, r) for s, r, *_ in report} == set(setting.runs())
    last = {(s, r): (loss, accuracy) for s, r, turn, loss, accuracy in report if turn == 2}
    assert all(loss < math.log(4) for (s, r), (loss, _) in last.items() if s in ("exact", "rfs", "magnitude"))
    assert last["rfs", 2][0] < last["rfs", 10][0] + 0.05
    lost = {r.scheme: r.loss_added for r in training.lost(spark.createDataFrame(report, REPORT)).collect()}
    assert set(lost) == set(training.SCHEMES) and lost["rfs"] < lost["sketch"]


def test_sketched_server_recovers_a_heavy_gradient(spark):
    g = vec(spark, [(0, str(k), 100.0 if k < 3 else 0.1) for k in range(50)])
    server = baselines.SketchedServer(g, 64, 3)
    assert {r.key for r in server.step(baselines.count_sketch_encode(g, 64)).collect()} == {"0", "1", "2"}


def test_error_memory_sends_everything_in_time(spark):
    v = heavy(spark, 12, 1).persist()
    rest, seen = v.limit(0), set()
    zero = v.withColumn("v", F.lit(0.0))
    for turn in range(4):
        sent, rest = baselines.topk_with_memory(v if not turn else zero, rest, 3)
        seen |= {r.key for r in sent.collect()}
    assert len(seen) == 12


def test_plan_limits_groups_before_the_shuffle(spark):
    name = "spark.sql.optimizer.windowGroupLimitThreshold"
    before = spark.conf.get(name)
    text = plan_text(ranked.best(ranked.with_score(heavy(spark)), 200, "window"))
    assert text.count("WindowGroupLimit") >= 2
    assert spark.conf.get(name) == before
    pruned = plan_text(V.part_vectors(spark, tables_dir(), 10))
    assert "l_extendedprice" not in pruned


def test_plan_of_the_centre_broadcasts_only_one_row(spark):
    e = ranked.ranked_fixed_size(heavy(spark), 20)
    text = plan_text(central.combine(e, ranked.headers(e)))
    assert "BroadcastNestedLoopJoin" in text or "CartesianProduct" not in text


def test_uniforms(spark):
    r = spark.range(20_000).select(u52(7, "score", F.col("id")).alias("a"), fast(7, "score", F.col("id")).alias("b"), u52(7, "place", F.col("id")).alias("c"))
    one = r.agg(F.avg("a"), F.avg("b"), F.corr("a", "b"), F.corr("a", "c"), F.min("a"), F.max("a")).first()
    assert one[0] == pytest.approx(0.5, abs=0.01) and one[1] == pytest.approx(0.5, abs=0.01)
    assert abs(one[2]) < 0.03 and abs(one[3]) < 0.03
    assert 0 < one[4] and one[5] < 1


def test_sql_functions(spark):
    register_sql(spark)
    row = spark.sql("SELECT evp_p(2D, 4D) AS p, evp_est(2D, 4D) AS e, evp_p(0D, 0D) AS z, rank_score(2D, 0.5D) AS s").first()
    assert tuple(row) == (0.5, 4.0, 0.0, 4.0)
    assert spark.range(1).select(inclusion(F.lit(2.0), F.lit(4.0))).first()[0] == 0.5


def test_engine_and_bytes(spark):
    eng = Engine(heavy(spark), 20)
    assert eng.suppress().count() > 0 and eng.topk(5).count() == 5
    assert eng.evaluate().first().keys == 300
    assert metrics.wire_bytes(eng.encode()).first().bytes == 20 * 16 + 16
    assert set(metrics.timed_stages({"a": eng.encode})) == {"a"}


def test_summaries_and_ranked_tables_survive_storage(spark, tmp_path):
    v = heavy(spark)
    e = ranked.ranked_fixed_size(v, 20)
    tables.write_summary(e, ranked.headers(e), f"{tmp_path}/s")
    entries, heads = tables.read_summary(spark, f"{tmp_path}/s")
    a = {r.key: r.est for r in central.combine(entries, heads).collect()}
    assert a == pytest.approx({r.key: r.est for r in central.combine(e, ranked.headers(e)).collect()})
    tables.write_ranked(ranked.rank_all(v), f"{tmp_path}/r")
    back = spark.read.parquet(f"{tmp_path}/r")
    assert ranked.cut_prefix(back, 7).count() == 14


def test_every_scheme_encodes_to_a_frame_and_decodes_from_it(spark):
    from geoagg.plans.schemes import FRAMES

    v = heavy(spark, 60, 3)
    truth = {r.key: r.est for r in central.exact_aggregate(v).collect()}
    for name, scheme in FRAMES.items():
        frame = scheme.encode(v, 20)
        assert {"device", "k", "k_sent", "c_bar"} <= set(frame.headers.columns)
        assert frame.headers.count() == 3, name
        out = {r.key: r for r in scheme.decode(frame).collect()}
        if name == "exact":
            assert {k: r.est for k, r in out.items()} == pytest.approx(truth)
        direct = {r.key: r.est for r in estimates(name, v, 20).collect()}
        assert {k: r.est for k, r in out.items()} == pytest.approx(direct), name
        bounds = {r.var_bound for r in out.values()}
        assert len(bounds) == 1 and (bounds == {None}) == (not scheme.bounded)


def test_heavy_hitters_control_finds_the_frequent_words(spark):
    words = V.words(tables.load_table(spark, tables_dir(), "documents")).select(F.col("word").alias("key"))
    top = {r.key for r in words.groupBy("key").count().orderBy(F.desc("count"), "key").limit(10).collect()}
    assert len(top & {r.key for r in baselines.spark_topk_control(words, 100).collect()}) >= 9


def test_a_device_with_an_empty_sample_counts_in_the_bound(spark):
    v = heavy(spark, 40, 4)
    constants = poisson.solve_c(v, 1)
    for seed in range(40):
        e = poisson.sample_with(v, constants, seed)
        if e.select("device").distinct().count() < 4:
            break
    heads = poisson.constant_headers(constants, e)
    assert heads.count() == 4 and heads.where("k_sent = 0").count() >= 1
    total = heads.agg(F.sum("c")).first()[0]
    assert all(r.var_bound == pytest.approx(total) for r in central.combine(e, heads).collect())
    none = ranked.constants(ranked.best(ranked.with_score(v), 0))
    assert none.count() == 4 and {r.k_sent for r in none.collect()} == {0}


def test_ranks_by_ranges_equal_ranks_by_device(spark):
    v = heavy(spark, 500, 3)
    a, b = (sorted(tuple(r) for r in ranked.rank_all(v, strategy=s).select("device", "key", "rank", "score", "next_score").collect()) for s in ("window", "range"))
    assert a == b


def test_sides_are_broadcast_only_while_they_are_few(spark, monkeypatch):
    from geoagg.plans import planner

    v = heavy(spark, 50, 4)
    side = v.groupBy("device").agg(F.count(F.lit(1)).alias("n"))
    assert "BroadcastHashJoin" in plan_text(planner.beside(v, side))
    monkeypatch.setattr(planner.few_rows, "__defaults__", (2,))
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        far = planner.beside(v, side)
        assert "SortMergeJoin" in plan_text(far) and far.count() == 200
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_smoothed_reports(spark):
    report = spark.createDataFrame([("a", r, float(r * r)) for r in range(5)], "scheme string, round int, loss double")
    got = [r.loss_smooth for r in metrics.smoothed(report, "loss", 1).orderBy("round").collect()]
    assert got == [0.0, 0.5, 2.5, 6.5, 12.5]


def test_sources(spark, tmp_path):
    assert tables.stream_rate(spark, 5).isStreaming
    rows = "device long, key string, v double"
    heavy(spark, 5, 1).write.csv(f"{tmp_path}/c")
    assert tables.load_file(spark, f"{tmp_path}/c", "csv", rows).count() == 5
    name = tables.device_trace_source(spark)
    assert spark.read.format(name).option("devices", 3).option("keys", 10).load().count() == 30


def test_stream_equals_batch(spark, tmp_path):
    """Stage one on a stream closes the same windows as the batch, stage two selects the same rows."""
    events = tables.load_table(spark, tables_dir(), "events")
    stream = spark.readStream.schema(events.schema).parquet(f"{tables_dir()}/events.parquet*")
    args = (F.col("event_type"), F.col("user_id"), F.col("value"))
    rows = ranked_stream.run_to_table(ranked_stream.windowed_vectors(stream, *args), f"{tmp_path}/rows", f"{tmp_path}/ck").persist()
    days = {r.start for r in rows.select("start").distinct().collect()}
    batch = ranked_stream.windowed_vectors(events, *args).where(F.col("start").isin(list(days)))
    pick = lambda df: sorted((r.start, r.device, r.key, round(r.est, 6)) for r in ranked_stream.select_windows(df, 5).collect())
    assert pick(rows) == pick(batch) and rows.count() > 0
    # Two batches of disjoint keys merged into the held selection give the same rows.
    empty = ranked_stream.with_score(rows.limit(0)).select("start", "device", "key", "v", "score")
    held = ranked_stream.merge_windows(empty, rows.where("key % 2 = 0"), 5)
    held = ranked_stream.merge_windows(held, rows.where("key % 2 = 1"), 5)
    merged = sorted((r.start, r.device, r.key, round(r.est, 6)) for r in ranked_stream.finish_windows(held, 5).collect())
    assert merged == pick(rows)


def test_budgets(spark):
    v = heavy(spark)
    assert metrics.budget_for_ratio(v, 10).first().k == 30
    limits = spark.createDataFrame([(0, 100), (1, 8)], "device long, bytes long")
    assert {r.device: r.k for r in ranked.budgets_from_bytes(limits).collect()} == {0: 5, 1: 0}
    assert metrics.sketch_width(30) == 20


def test_growth_exponent_over_all_keys_by_brute_force(spark, tmp_path):
    import hashlib

    from geoagg import registry

    counts = {k: 1 + k * 7 % 40 for k in range(1, 601)}
    lines = [(n, k, n, n, 1.0) for k, m in counts.items() for n in range(m)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double").write.parquet(f"{tmp_path}/lineitem.parquet")

    def uniform(device, key):
        return (int(hashlib.md5(f"7|score|{device}|{key}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52

    points = {"rfs": [], "topk": []}
    for n in (10, 20, 40, 80):
        est = {"rfs": dict.fromkeys(counts, 0.0), "topk": dict.fromkeys(counts, 0.0)}
        for device in range(n):
            ranked = sorted(((1 / uniform(device, k) - 1) * v * v, k) for k, v in counts.items())[::-1]
            for _, k in ranked[:25]:
                est["rfs"][k] += counts[k] + ranked[25][0] / counts[k]
            for k in sorted(counts, key=lambda k: (-counts[k], k))[:25]:
                est["topk"][k] += counts[k]
        for scheme, e in est.items():
            points[scheme].append((math.log(n), math.log(math.sqrt(sum((e[k] - n * v) ** 2 for k, v in counts.items()) / len(counts)))))
    got = {r.scheme: r.exponent for r in registry.QUERIES["metric_growth_exponent"](spark, str(tmp_path)).collect()}
    spark.catalog.clearCache()
    assert set(got) == set(points)
    for scheme, xy in points.items():
        mx, my = (sum(p[j] for p in xy) / 4 for j in (0, 1))
        slope = sum((x - mx) * (y - my) for x, y in xy) / sum((x - mx) ** 2 for x, _ in xy)
        assert abs(got[scheme] - slope) <= 1.1e-5
    spark.catalog.clearCache()


def events_at(spark, tmp_path, n: int, users: int) -> str:
    """A folder with events of so many users, n rows of each of two types."""
    r = spark.range(2 * n)
    kind = F.when(F.col("id") < n, "click").otherwise("view")
    r.select(F.col("id").alias("event_id"), F.lit("2024-01-01").cast("timestamp_ntz").alias("ts"), (F.col("id") % users).alias("user_id"), kind.alias("event_type"), F.lit(1.0).alias("value"), F.lit("{}").alias("props")).write.parquet(f"{tmp_path}/events.parquet")
    return str(tmp_path)


def test_users_are_counted_exactly_however_many(spark, tmp_path):
    d = events_at(spark, tmp_path, 50_000, 40_000)
    assert sorted(map(tuple, QUERIES["rel_hll_users"](spark, d).collect())) == [("click", 40_000), ("view", 40_000)]


def test_a_budget_above_every_device_is_exact_however_large_they_are(spark, tmp_path):
    d = events_at(spark, tmp_path, 3_000, 1_500)
    rows = QUERIES["rfs_k_exceeds_nnz"](spark, d).collect()
    assert sorted(map(tuple, rows)) == [(user, 4.0, 0.0) for user in range(1_500)]


def test_leaves_send_for_all_schemes_at_once_what_each_sends_alone(spark):
    from geoagg.operators.hierarchy import leaf_entries

    v = heavy(spark, 300, 7).withColumn("v", F.ceil(F.col("v") / 20).cast("double")).union(vec(spark, [(9, "a", 2.0), (9, "b", -1.0), (10, "a", 3.0)])).repartition(3, "device")
    for held in (50, 1_000_000):
        got = leaf_entries(v, 40, held_values=held).collect()
        rows = lambda e: {(r.device, r.key): r.est for r in e.collect()}
        for name, alone in (
            ("rfs", ranked.ranked_fixed_size(v, 40, salt="score0")),
            ("topk", baselines.topk_encode(v, 40)),
            ("iceberg", poisson.poisson_sample(baselines.iceberg_probability(v, 40), salt="score0")),
        ):
            assert {(r.device, r.key): r[name] for r in got if r[name] is not None} == pytest.approx(rows(alone))


def test_trees_read_the_texts_no_more_once_their_estimates_are_made(spark, sf):
    from geoagg.workloads import experiments

    assert "regexp_extract_all" not in plan_text(experiments.tree_estimates(spark, sf))
