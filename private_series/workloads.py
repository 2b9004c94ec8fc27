"""Registered queries of the reference methods, baselines, measures and experiments, and their SQL twins."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from private_series.core import assign as asg
from private_series.core import budget as bud
from private_series.core import inertia, kmeans, noise, oracle, protocol, relational
from private_series.core.families import Families
from private_series.crypto import scheme as cs
from private_series.crypto.udfs import homomorphic_sum, register_scheme, seal, seal_partition_sums
from private_series.functions.register import register_all
from private_series.functions.vectors import dist2, dot, norm2, smooth_circular, vec_sub
from private_series.gossip import bounds, rounds
from private_series.params import ELECTRICITY_SENSITIVITY, GROWTH_SENSITIVITY, ClusterParams, PrivacyParams, default_window
from private_series.plans.stored import keep_until_exit, let_go, stored
from private_series.prng import laplace_col, u01
from private_series.sources import views
from private_series.sources.tables import load, save_series

Q = dict[str, Callable[[SparkSession, str], DataFrame]]
K, SEED = 10, 42
VIEWS = {"points": (views.points, oracle.POINTS, 2, False), "profile": (views.events_profile, oracle.PROFILE, 24, True), "growth": (views.growth, oracle.GROWTH, 20, True), "vectors": (views.vectors, oracle.VECTORS, 64, False)}


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return stored(VIEWS[name][0](spark, sf_dir), name)


def series_long(spark, sf_dir, name):
    return views.explode_series(VIEWS[name][0](spark, sf_dir)).withColumn("value", F.round("value", 6))


# ---- clustering -----------------------------------------------------------------------------------------------------


def first_centroids(spark, sf_dir, name, k=K):
    s = view(spark, sf_dir, name)
    return s, kmeans.init_centroids(s, k, seed=SEED)


def init_sample(spark, sf_dir):
    _, c = first_centroids(spark, sf_dir, "points")
    return spark.createDataFrame([(i, j, round(float(x), 6)) for i, row in enumerate(c) for j, x in enumerate(row)], "cluster_id int, dim int, value double")


def assign_nearest(spark, sf_dir, name="points", method="auto"):
    s, c = first_centroids(spark, sf_dir, name)
    return asg.assign(s, list(range(len(c))), c, method).select("series_id", "cluster_id", F.round("dist2", 6).alias("dist2"))


def assign_top3(spark, sf_dir):
    s, c = first_centroids(spark, sf_dir, "points")
    near = asg.nearest_m(s, list(range(len(c))), c, 3)
    return near.select("series_id", F.posexplode("nearest").alias("rank", "x")).select("series_id", "rank", F.col("x.i").alias("cluster_id"), F.round("x.d", 6).alias("dist2"))


def cluster_totals(spark, sf_dir, fused=True):
    s, c = first_centroids(spark, sf_dir, "growth")
    ids = list(range(len(c)))
    t = asg.assign_and_total(s, ids, c) if fused else asg.cluster_totals(asg.assign(s, ids, c), 20)
    return t.select("cluster_id", F.col("cnt").cast("long").alias("cnt"), F.round("sumsq", 5).alias("sumsq"), *[F.round(F.col("sum")[j], 5).alias(f"s{j}") for j in (0, 10, 19)])


def centroid_shift(spark, sf_dir, metric="max"):
    """Convergence test of the first iteration as a query: how far the means are from the centroids they came from."""
    s, c = first_centroids(spark, sf_dir, "points")
    old = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(c)], "cluster_id int, centroid array<double>")
    t = asg.assign_and_total(s, list(range(len(c))), c)
    new = t.select("cluster_id", F.transform("sum", lambda x: x / F.col("cnt")).alias("centroid"))
    return kmeans.has_converged(old, new, 0.1, metric).select(F.round("moved", 6).alias("moved"), "converged")


def series_left_out(spark, sf_dir):
    """Series of orders that can't be assigned: customers whose price is missing in a stretch count, rather than stop the run."""
    s = order_profiles(spark, sf_dir).withColumn("values", F.transform("values", lambda x: F.when(x > 0, x)))
    return asg.left_out(s, 8)


def cluster_labels(spark, sf_dir):
    """Customers' clusters with what is known of the customers: segment and region by cluster."""
    s = stored(order_profiles(spark, sf_dir), "devices")
    a = asg.assign(s, list(range(3)), np.array([[x] * 8 for x in LEVELS]))
    c = load(spark, sf_dir, "customer", "c_custkey", "c_mktsegment")
    return a.join(c, F.col("series_id").cast("long") == F.col("c_custkey")).groupBy("cluster_id", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


def cluster_describe(spark, sf_dir):
    s, c = first_centroids(spark, sf_dir, "points")
    d = asg.describe_clusters(asg.assign(s, list(range(len(c))), c), 2)
    return d.select("cluster_id", "dim", "cnt", *[F.round(x, 6).alias(x) for x in ("mean", "low", "high", "dev")])


def inertia_identity(spark, sf_dir, name="points"):
    """Intra, inter and full inertia of the clusters around their true means; intra + inter = full."""
    s, c = first_centroids(spark, sf_dir, name)
    n = c.shape[1]
    sums, counts, squares = (x[..., :] for x in kmeans.totals_of(s, [(list(range(len(c))), c)])[0])
    used = counts > 0
    sums, counts, squares = sums[used], counts[used], squares[used]
    g = inertia.global_center(s, n)
    row = (inertia.pre_inertia(sums, counts, squares), inertia.inter_inertia(sums / counts[:, None], counts, g), inertia.full_inertia(s, n))
    return spark.createDataFrame([tuple(round(x, 6) for x in row)], "intra double, inter double, full_inertia double")


def trace_frame(spark, result):
    rows = [(r[1], r[2], round(r[3], 6), None if r[4] != r[4] else round(r[4], 6)) for r in result.trace]
    return spark.createDataFrame(rows, "iteration int, n_centroids int, pre_inertia double, post_inertia double")


def seeded(key="noise"):
    return lambda i, ids, sums, counts, b: noise.perturb_portable(ids, sums, counts, b, f"{key}:{i}")


def kmeans_run(spark, sf_dir, name="points", iterations=3, strategy=None, w=0, churn=0.0, k=K, epsilon=math.log(2), theta=0.0):
    s = view(spark, sf_dir, name)
    p = PrivacyParams(epsilon=epsilon, strategy=strategy, smoothing=w or None) if strategy else None
    r = kmeans.perturbed_kmeans(s, ClusterParams(k=k, max_iterations=iterations, theta=theta), p, churn=churn, draw=seeded(), ordered=VIEWS[name][3])
    return trace_frame(spark, r)


def kmeans_sql(name, iterations, strategy=None, w=0, churn=0.0, k=K, epsilon=math.log(2)):
    eps = [bud.budget(strategy, i, epsilon, iterations) for i in range(1, iterations + 1)] if strategy else None
    return oracle.kmeans(VIEWS[name][1], VIEWS[name][2], k, iterations, eps, SEED, w, churn=churn)


def first_step_sql(name, final, k=K):
    return oracle.kmeans(VIEWS[name][1], VIEWS[name][2], k, 1, None, SEED, final=final)


CORE: Q = {
    "series_user_day_hour": partial(series_long, name="profile"),
    "series_part_cumulative": partial(series_long, name="growth"),
    "points_scaled": partial(series_long, name="points"),
    "vectors_scaled": partial(series_long, name="vectors"),
    "init_sample": init_sample,
    "assign_nearest": assign_nearest,
    "assign_sql_form": partial(assign_nearest, method="sql"),
    "assign_expr_form": partial(assign_nearest, method="expr"),
    "assign_kernel_form": partial(assign_nearest, method="kernel"),
    "assign_top3": assign_top3,
    "cluster_totals": cluster_totals,
    "cluster_totals_builtin": partial(cluster_totals, fused=False),
    "cluster_describe": cluster_describe,
    "cluster_labels": cluster_labels,
    "centroid_shift": centroid_shift,
    "centroid_shift_mean": partial(centroid_shift, metric="mean"),
    "series_left_out": series_left_out,
    "inertia_points": inertia_identity,
    "inertia_profile": partial(inertia_identity, name="profile"),
    "inertia_growth": partial(inertia_identity, name="growth"),
    "kmeans_3_iterations": kmeans_run,
    "kmeans_growth_plain": partial(kmeans_run, name="growth"),
    "perturbed_kmeans_g": partial(kmeans_run, iterations=2, strategy="G"),
    "perturbed_kmeans_gf": partial(kmeans_run, iterations=2, strategy="GF"),
    "perturbed_kmeans_uf": partial(kmeans_run, iterations=2, strategy="UF"),
    "perturbed_kmeans_uniform": partial(kmeans_run, iterations=2, strategy="uniform"),
    "perturbed_kmeans_g_sma": partial(kmeans_run, name="profile", iterations=2, strategy="G", w=4, epsilon=200.0),
    "perturbed_kmeans_gf_sma": partial(kmeans_run, name="growth", iterations=2, strategy="GF", w=4, epsilon=200.0),
    "perturbed_kmeans_uf_sma": partial(kmeans_run, name="growth", iterations=2, strategy="UF", w=4, epsilon=200.0),
    "churn_iteration_25": partial(kmeans_run, iterations=2, churn=0.25),
}
_D = "list_sum(list_transform(range(1, {n} + 1), lambda j: (a.v[j] - c.v[j]) * (a.v[j] - c.v[j])))"
_NEAR = "SELECT a.series_id, a.cid AS cluster_id, round(" + _D.format(n=2) + ", 6) AS dist2 FROM a1 a JOIN c0 c USING (cid)"
_IDENTITY = "SELECT round((SELECT sum(q - list_sum(list_transform(sm, lambda x: x * x)) / cnt) / sum(cnt) FROM t1), 6) AS intra, round((SELECT sum(q) / sum(cnt) FROM t1) - (SELECT sum(m * m) FROM (SELECT avg(v[d]) AS m FROM s, (SELECT unnest(range(1, {n} + 1)) AS d) GROUP BY d)) - (SELECT sum(q - list_sum(list_transform(sm, lambda x: x * x)) / cnt) / sum(cnt) FROM t1), 6) AS inter, round((SELECT sum(q) / sum(cnt) FROM t1) - (SELECT sum(m * m) FROM (SELECT avg(v[d]) AS m FROM s, (SELECT unnest(range(1, {n} + 1)) AS d) GROUP BY d)), 6) AS full_inertia"
_TOTALS = "SELECT cid AS cluster_id, cnt::BIGINT AS cnt, round(q, 5) AS sumsq, round(sm[1], 5) AS s0, round(sm[11], 5) AS s10, round(sm[20], 5) AS s19 FROM t1"
CORE_SQL = {
    "series_user_day_hour": oracle.long_rows(oracle.PROFILE),
    "series_part_cumulative": oracle.long_rows(oracle.GROWTH),
    "points_scaled": oracle.long_rows(oracle.POINTS),
    "vectors_scaled": oracle.long_rows(oracle.VECTORS),
    "init_sample": first_step_sql("points", "SELECT cid AS cluster_id, dim::INT AS dim, round(v[dim + 1], 6) AS value FROM c0, LATERAL (SELECT unnest(range(0, 2)) AS dim)"),
    **dict.fromkeys(("assign_nearest", "assign_sql_form", "assign_expr_form", "assign_kernel_form"), first_step_sql("points", _NEAR)),
    "assign_top3": first_step_sql("points", "SELECT series_id, (r - 1)::INT AS rank, cid AS cluster_id, round(d, 6) AS dist2 FROM (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY d, cid) AS r FROM (SELECT a.series_id, c.cid, " + _D.format(n=2) + " AS d FROM s a CROSS JOIN c0 c)) WHERE r <= 3"),
    **dict.fromkeys(("cluster_totals", "cluster_totals_builtin"), first_step_sql("growth", _TOTALS)),
    "cluster_describe": first_step_sql("points", "SELECT cid AS cluster_id, (d - 1)::INT AS dim, count(*) AS cnt, round(avg(v[d]), 6) AS mean, round(min(v[d]), 6) AS low, round(max(v[d]), 6) AS high, round(stddev_pop(v[d]), 6) AS dev FROM a1, (SELECT unnest([1, 2]) AS d) GROUP BY cid, d"),
    "inertia_points": first_step_sql("points", _IDENTITY.format(n=2)),
    "inertia_profile": first_step_sql("profile", _IDENTITY.format(n=24)),
    "inertia_growth": first_step_sql("growth", _IDENTITY.format(n=20)),
    "kmeans_3_iterations": kmeans_sql("points", 3),
    "kmeans_growth_plain": kmeans_sql("growth", 3),
    "perturbed_kmeans_g": kmeans_sql("points", 2, "G"),
    "perturbed_kmeans_gf": kmeans_sql("points", 2, "GF"),
    "perturbed_kmeans_uf": kmeans_sql("points", 2, "UF"),
    "perturbed_kmeans_uniform": kmeans_sql("points", 2, "uniform"),
    "perturbed_kmeans_g_sma": kmeans_sql("profile", 2, "G", 4, epsilon=200.0),
    "perturbed_kmeans_gf_sma": kmeans_sql("growth", 2, "GF", 4, epsilon=200.0),
    "perturbed_kmeans_uf_sma": kmeans_sql("growth", 2, "UF", 4, epsilon=200.0),
    "churn_iteration_25": kmeans_sql("points", 2, churn=0.25),
}


# ---- budgets, noise, bounds -----------------------------------------------------------------------------------------


def release_days(spark, sf_dir):
    """(user_id, iteration, n): the events of each user in ten releases, one every three days from the first of January."""
    e = load(spark, sf_dir, "events", "user_id", "ts")
    i = F.greatest(F.lit(1), F.least(F.lit(10), F.floor(F.datediff("ts", F.lit("2024-01-01").cast("date")) / 3) + 1)).cast("int")
    return e.groupBy("user_id", i.alias("iteration")).agg(F.count(F.lit(1)).alias("n"))


def budget_table(spark, sf_dir, strategy):
    """What each release that a user takes part in gets of the user's budget."""
    e = bud.budget_expr(strategy, F.col("iteration"), math.log(2))
    return release_days(spark, sf_dir).select("user_id", "iteration", "n", F.round(e, 9).alias("eps"))


def ledger_running(spark, sf_dir):
    """The ledger of the releases: each is charged in its turn, with the users it covers."""
    covered = release_days(spark, sf_dir).groupBy("iteration").agg(F.count(F.lit(1)).alias("users"))
    ledger = bud.PrivacyLedger(math.log(2))
    for r in covered.orderBy("iteration").collect():  # ten releases
        ledger.charge(r["iteration"], bud.budget("G", r["iteration"], math.log(2)), "G", 0.999)
    charged = ledger.frame(spark).select("iteration", F.round("eps", 9).alias("eps"), F.round("cum_eps", 9).alias("cum_eps"))
    return charged.join(F.broadcast(covered), "iteration").select("iteration", "users", "eps", "cum_eps")


def worked_bounds(spark, sf_dir):
    """The bound worked for a million, and for as many participants as there are customers with orders and customers of each order status."""
    atom = bounds.delta_atom(0.995, 10, 24)
    o = load(spark, sf_dir, "orders", "o_custkey", "o_orderstatus")
    some = o.groupBy(F.concat(F.lit("customers_"), "o_orderstatus").alias("name")).agg(F.countDistinct("o_custkey").alias("n"))
    found = some.unionByName(o.agg(F.countDistinct("o_custkey").alias("n")).select(F.lit("customers").alias("name"), "n")).collect()  # a row a status
    rows = [(f"{what}_{r['name']}", float(v)) for r in found for what, v in (("population", r["n"]), ("required_exchanges", bounds.required_exchanges(r["n"], 1, 1e-12, 1 - atom)), ("exact_exchanges", round(bounds.exchanges(r["n"], 1, 1e-12, 1 - atom), 2)))]
    rows += [
        ("required_exchanges", float(bounds.required_exchanges(1e6, 1, 1e-12, 1 - atom))),
        ("exact_exchanges", round(bounds.exchanges(1e6, 1, 1e-12, 1 - atom), 2)),
        ("failure_prob_e51", round(bounds.failure_prob(100, 1e6, 1, 1e-9) * 1e51, 2)),
        ("delta_atom_e5", round((1 - atom) * 1e5, 4)),
        ("electricity_sensitivity", float(ELECTRICITY_SENSITIVITY)),
        ("growth_sensitivity", float(GROWTH_SENSITIVITY)),
        ("set_bytes", float(protocol.bytes_per_set(50, 20, 1024)[0])),
        ("set_bytes_sealed", float(protocol.bytes_per_set(50, 20, 1024)[1])),
    ]
    return spark.createDataFrame(rows, "name string, value double")


def laplace_noise_table(spark, sf_dir):
    c = load(spark, sf_dir, "customer", "c_custkey")
    return c.select("c_custkey", F.round(laplace_col(u01(F.lit("7"), F.col("c_custkey")), F.lit(1.0)), 6).alias("draw"))


def spread_people(spark, sf_dir):
    """All customers, 5,000 a task, and their number."""
    p = people(spark, sf_dir)
    n = p.count()
    return p.repartition(max(1, -(-n // 5000))), n


def noise_share_moments(spark, sf_dir):
    """Total of a share of every customer, a dimension, against one Laplace draw: mean, variance over 400 dimensions (variance near 2)."""
    p, owners = spread_people(spark, sf_dir)
    total = noise.totals_of_shares(p, max(1, owners), 1.0, 400, seed=3)
    each = total.select(F.explode("noise").alias("x"), "owners")
    return each.agg(F.round(F.avg("x"), 4).alias("mean"), F.round(F.var_pop("x"), 4).alias("variance"), F.max("owners").alias("owners"))


def noise_uniqueness(spark, sf_dir):
    """Shares of all customers, of which one sent twice, for a noise made for a hundred."""
    p = people(spark, sf_dir)
    once = noise.noise_shares(p, 100, 1.0, 3, seed=3)
    twice = once.union(once.where(F.col("participant_id") == 1))
    return noise.check_noise(once, 100).withColumn("sent", F.lit("once")).union(noise.check_noise(twice, 100).withColumn("sent", F.lit("one twice")))


def noise_with_surplus(spark, sf_dir):
    """Variance of totals of all customers' shares, a tenth more than counted on, without and with the random correction, per unit scale."""
    (p, owners), dims = spread_people(spark, sf_dir), 2000
    counted_on = max(1, round(owners / 1.1))
    total = np.array(noise.totals_of_shares(p, counted_on, 1.0, dims, seed=5).first()["noise"])
    fixed = total - noise.noise_correction(owners, counted_on, 1.0, dims, np.random.default_rng(5))
    rows = [(n, owners, float(x.mean()), float(x.var()), noise.expected_variance(1.0, owners / counted_on - 1, n == "corrected")) for n, x in (("uncorrected", total), ("corrected", fixed))]
    return spark.createDataFrame(rows, "variant string, owners long, mean double, variance double, expected double")


def smooth_query(spark, sf_dir):
    s = VIEWS["growth"][0](spark, sf_dir)
    return s.select("series_id", F.posexplode(smooth_circular(F.col("values"), 4, 20)).alias("dim", "value")).withColumn("value", F.round("value", 6))


def clip_rescale(spark, sf_dir):
    e = load(spark, sf_dir, "events", "event_id", "value")
    return e.select("event_id", F.round(views.rescale(F.array(F.greatest(F.lit(0.0), F.least(F.lit(100.0), F.col("value")))), 0.0, 100.0)[0], 6).alias("x"))


def replicate_jitter(spark, sf_dir):
    r = views.replicate(VIEWS["points"][0](spark, sf_dir), 3, 0.01)
    return r.select("series_id", F.round(F.col("values")[0], 6).alias("x"), F.round(F.col("values")[1], 6).alias("y"))


def sample_query(spark, sf_dir):
    return views.sample_series(VIEWS["profile"][0](spark, sf_dir), 100).select("series_id")


def bounded(spark, sf_dir):
    s = VIEWS["profile"][0](spark, sf_dir).withColumn("person", F.split("series_id", ":")[0])
    return views.bound_contributions(s, "person", 3).select("person", "series_id")


_LN2 = repr(math.log(2))
_BUDGETS = {"g": f"{_LN2} / pow(2, i)", "gf": f"{_LN2} / (4 * pow(2, ceil(i / 4.0)))", "uf": f"CASE WHEN i <= 5 THEN {_LN2} / 5 ELSE 0 END", "uniform": f"{_LN2} / 10"}
NOISE: Q = {f"budget_{k}": partial(budget_table, strategy=k.upper() if k != "uniform" else k) for k in _BUDGETS} | {
    "ledger_running": ledger_running,
    "w10_bounds": worked_bounds,
    "laplace_noise_table": laplace_noise_table,
    "noise_share_moments": noise_share_moments,
    "noise_with_surplus": noise_with_surplus,
    "noise_uniqueness": noise_uniqueness,
    "smooth_circular": smooth_query,
    "clip_rescale": clip_rescale,
    "replicate_jitter": replicate_jitter,
    "sample_series": sample_query,
    "bound_contributions": bounded,
}
_RELEASES = "SELECT user_id, greatest(1, least(10, floor(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) / 3) + 1))::INT AS i, count(*) AS n FROM events GROUP BY ALL"
NOISE_SQL = {f"budget_{k}": f"SELECT user_id, i AS iteration, n, round(({e})::DOUBLE, 9) AS eps FROM ({_RELEASES})" for k, e in _BUDGETS.items()} | {
    "ledger_running": f"SELECT i AS iteration, users, round({_LN2} / pow(2, i), 9) AS eps, round(sum({_LN2} / pow(2, i)) OVER (ORDER BY i), 9) AS cum_eps FROM (SELECT i, count(*) AS users FROM ({_RELEASES}) GROUP BY i)",
    "w10_bounds": """WITH a AS (SELECT pow(0.995, 1.0 / 480) AS atom),
o AS (SELECT 'customers_' || o_orderstatus AS name, count(DISTINCT o_custkey) AS n FROM orders GROUP BY o_orderstatus UNION ALL SELECT 'customers', count(DISTINCT o_custkey) FROM orders),
p AS (SELECT name, n, 0.581 * (ln(n) + 2 * ln(1e12) + ln(1 / (1 - atom))) AS e FROM o, a), x AS (SELECT 0.581 * (ln(1e6) + 2 * ln(1e12) + ln(1 / (1 - atom))) AS e, atom FROM a)
SELECT 'required_exchanges' AS name, ceil(e)::DOUBLE AS value FROM x UNION ALL SELECT 'exact_exchanges', round(e, 2)::DOUBLE FROM x
UNION ALL SELECT 'failure_prob_e51', round(exp(ln(1e6) + 2 * ln(1e9) - 100 / 0.581) * 1e51, 2)::DOUBLE UNION ALL SELECT 'delta_atom_e5', round((1 - atom) * 1e5, 4)::DOUBLE FROM x
UNION ALL SELECT 'population_' || name, n::DOUBLE FROM p UNION ALL SELECT 'required_exchanges_' || name, ceil(e)::DOUBLE FROM p UNION ALL SELECT 'exact_exchanges_' || name, round(e, 2)::DOUBLE FROM p
UNION ALL SELECT 'electricity_sensitivity', 1920::DOUBLE UNION ALL SELECT 'growth_sensitivity', 1000::DOUBLE
UNION ALL SELECT 'set_bytes', (50 * 21 * 1024 / 8)::DOUBLE UNION ALL SELECT 'set_bytes_sealed', (50 * 21 * 2048 / 8)::DOUBLE""",
    "laplace_noise_table": f"SELECT c_custkey, round(-sign(u - 0.5) * ln(1 - 2 * abs(u - 0.5)), 6) AS draw FROM (SELECT c_custkey, {oracle.u01_sql(chr(39) + '7:' + chr(39) + ' || c_custkey')} AS u FROM customer)",
    "noise_uniqueness": "SELECT count(*) AS shares, count(DISTINCT c_custkey) AS owners, true AS one_each, count(*) >= 100 AS enough, 'once' AS sent FROM customer UNION ALL SELECT count(*) + 1, count(DISTINCT c_custkey), false, count(*) >= 100, 'one twice' FROM customer",
    "smooth_circular": f"SELECT series_id, j::INT AS dim, round((SELECT sum(v[((j + o + 20) % 20 + 1)::INT]) FROM range(-2, 3) r(o)) / 5, 6) AS value FROM ({oracle.GROWTH}), range(0, 20) t(j)",
    "clip_rescale": "SELECT event_id, round(greatest(0.0::DOUBLE, least(100.0::DOUBLE, value)) / 100, 6) AS x FROM events",
    "replicate_jitter": f"SELECT sid || '#' || r AS series_id, round(CASE WHEN r = 0 THEN v[1] ELSE greatest(0, least(1, v[1] + ({oracle.u01_sql(chr(39) + '42:' + chr(39) + ' || sid || ' + chr(39) + ':' + chr(39) + ' || r || ' + chr(39) + ':0' + chr(39))} * 2 - 1) * 0.01::DOUBLE)) END, 6) AS x, round(CASE WHEN r = 0 THEN v[2] ELSE greatest(0, least(1, v[2] + ({oracle.u01_sql(chr(39) + '42:' + chr(39) + ' || sid || ' + chr(39) + ':' + chr(39) + ' || r || ' + chr(39) + ':1' + chr(39))} * 2 - 1) * 0.01::DOUBLE)) END, 6) AS y FROM (SELECT series_id AS sid, v FROM ({oracle.POINTS})), range(0, 3) t(r)",
    "sample_series": f"SELECT series_id FROM ({oracle.PROFILE}) ORDER BY md5('42:' || series_id) LIMIT 100",
    "bound_contributions": f"SELECT split_part(series_id, ':', 1) AS person, series_id FROM ({oracle.PROFILE}) QUALIFY row_number() OVER (PARTITION BY split_part(series_id, ':', 1) ORDER BY md5('42:' || series_id)) <= 3",
}


# ---- gossip -----------------------------------------------------------------------------------------------------------


def people(spark, sf_dir, table="customer", key="c_custkey"):
    return load(spark, sf_dir, table, key).select(F.col(key).cast("long").alias("participant_id")).distinct()


def gossip_rounds(spark, sf_dir, kind="sum", table="customer", key="c_custkey", churn=0.0):
    p = people(spark, sf_dir, table, key)
    if kind in ("sum", "deferred"):
        f = rounds.sum_round if kind == "sum" else rounds.deferred_round
        s = rounds.run_rounds(rounds.seed_weight(p), lambda d, r: f(d, r, SEED, churn), 3)
        return s.select("participant_id", F.round("sigma", 6).alias("sigma"), F.round("omega", 6).alias("omega"), *(["n"] if kind == "deferred" else []), "msgs")
    zero = F.lit(0).cast("long").alias("msgs")
    if kind == "spread":
        return rounds.run_rounds(p.select("participant_id", F.col("participant_id").alias("best"), zero), lambda d, r: rounds.spread_round(d, r, SEED, churn), 3)
    start = p.select("participant_id", (F.col("participant_id") % 97).cast("int").alias("share_id"), F.expr("cast(array() as array<int>)").alias("opened"), zero)
    s = rounds.run_rounds(start, lambda d, r: rounds.open_round(d, r, SEED, 8, churn), 3)
    return s.select("participant_id", F.size("opened").alias("n_opened"), "msgs")


def gossip_mass(spark, sf_dir):
    s = rounds.run_rounds(rounds.seed_weight(people(spark, sf_dir)), lambda d, r: rounds.sum_round(d, r, SEED), 3)
    return rounds.mass(s).select(F.round("sigma", 6).alias("sigma"), F.round("omega", 6).alias("omega"), "participants")


def late_participants(spark, sf_dir):
    """Devices at different iterations: three rounds in which who is behind takes the newer side's state."""
    p = people(spark, sf_dir).select("participant_id", (F.col("participant_id") % 5).cast("int").alias("iteration"), (F.col("participant_id") % 5 * 10).cast("long").alias("version"), F.lit(0).cast("long").alias("msgs"))
    return rounds.run_rounds(p, lambda d, r: rounds.catch_up_round(d, r, SEED, 0.25), 3)


def populations(spark, sf_dir, names=("customer", "orders", "lineitem", "million")):
    """Participants: customers, orders, lines, and a million ids."""
    lines = load(spark, sf_dir, "lineitem", "l_orderkey").select(F.monotonically_increasing_id().alias("participant_id"))
    million = spark.range(1_000_000).withColumnRenamed("id", "participant_id")
    for name, df in (("customer", people(spark, sf_dir)), ("orders", people(spark, sf_dir, "orders", "o_orderkey")), ("lineitem", lines), ("million", million)):
        if name in names:
            p = stored(df, "people")
            yield name, p, p.count()


def sum_latency(spark, sf_dir, view=30):
    """Messages a participant until every estimate is within an absolute error; partners from views of 30, or uniform (view 0)."""
    out = []
    for name, p, n in populations(spark, sf_dir):
        state, held = rounds.seed_weight(p), 0
        for target in (1.0, 0.1, 0.01, 0.001):  # one run, stopped at each target in turn
            before, (state, more, err) = state, rounds.fast_sum(state, 400 - held, n, SEED, rounds_per_shuffle=10, view=view, until=target, exact=float(n), epoch=held)
            let_go(before) if more else None
            held += more
            out.append((name, n, target, held, float(state.agg(F.avg("msgs")).first()[0]), err))
    return spark.createDataFrame(out, "participants string, population long, target double, rounds int, messages double, error double")


def gossip_churn_error(spark, sf_dir):
    """Relative error of the sum, mean and largest, after 100 messages a participant under churn."""
    out = []
    for name, p, n in populations(spark, sf_dir):
        for q in (0.1, 0.25, 0.5):
            s, held, err = rounds.fast_sum(rounds.seed_weight(p), round(100 / (1 - q)), n, SEED, q, rounds_per_shuffle=50, exact=float(n))
            mean = s.agg(F.avg(F.abs(F.try_divide("sigma", "omega") - n))).first()[0]
            out.append((name, n, q, held, mean / n, err / n))
    return spark.createDataFrame(out, "participants string, population long, churn double, rounds int, mean_error double, largest_error double")


def spread_latency(spark, sf_dir):
    """Exchanges until all participants hold the smallest of their random identifiers."""
    out = []
    for name, p, n in populations(spark, sf_dir):
        start = p.select("participant_id", F.abs(F.xxhash64("participant_id", F.lit(SEED))).alias("best"))
        _, last = rounds.fast_spread(start, n, SEED)
        out.append((name, n, last))
    return spark.createDataFrame(out, "participants string, population long, messages int")


#: Shares times participants that an opening may hold at once; the largest setting published at a million devices needs 10**8.
OPEN_CELLS = 100_000_000


def open_latency(spark, sf_dir):
    """Exchanges a participant until everyone has applied a share of all key shares; settings beyond OPEN_CELLS have null messages."""
    out = []
    for name, p, n in populations(spark, sf_dir):
        for ratio in (0.00001, 0.0001, 0.001, 0.01, 0.1):
            tau = max(1, round(ratio * n))
            mean = None
            if tau * n <= OPEN_CELLS and tau <= 1000:
                _, mean = rounds.fast_open(p.select("participant_id", F.col("participant_id").alias("share_id")), tau, n, SEED, rounds_per_shuffle=10 if tau < 200 else 100)
            out.append((name, n, ratio, tau, mean))
    return spark.createDataFrame(out, "participants string, population long, ratio double, threshold int, messages double")


def iteration_time(spark, sf_dir):
    """Exchanges of an iteration over the orders (two sums within 0.001, a dissemination, an opening by 0.1 % of the shares), measured, and its time.

    The time takes the measured cost of adding and opening one value, for 50 means of 20 values at first and 20 means later.
    """
    p = stored(people(spark, sf_dir, "orders", "o_orderkey"), "people")
    n = p.count()
    s, _, _ = rounds.fast_sum(rounds.seed_weight(p), 400, n, SEED, rounds_per_shuffle=10, until=0.001, exact=float(n))
    _, spread = rounds.fast_spread(p.select("participant_id", F.abs(F.xxhash64("participant_id")).alias("best")), n, SEED)
    _, opening = rounds.fast_open(p.select("participant_id", F.col("participant_id").alias("share_id")), max(1, round(0.001 * n)), n, SEED)
    sums = float(s.agg(F.avg("msgs")).first()[0])
    cost = {r["measure"]: r["mean"] for r in local_costs(spark, sf_dir, repeats=2).collect()}
    latency = float(bounds.iteration_latency(sums, spread, opening))

    def seconds(k):
        cells, size = k * 21, protocol.bytes_per_set(k, 20, 1024)[0]
        moved = protocol.projected_iteration_time(2 * sums, cost["add"] * cells, 2, size) + protocol.projected_iteration_time(opening, 2 * cost["partial_open"] * cells, 4, size)
        return moved + cost["encrypt"] * cells * 2 + cost["combine"] * cells

    row = (n, sums, float(spread), opening, latency, seconds(50), seconds(20))
    return spark.createDataFrame([row], "population long, sum_messages double, spread_messages double, open_messages double, messages double, first_iteration_s double, fifth_iteration_s double")


GOSSIP: Q = {
    "gossip_sum_3_rounds": gossip_rounds,
    "gossip_sum_orders": partial(gossip_rounds, table="orders", key="o_orderkey"),
    "gossip_sum_churn": partial(gossip_rounds, churn=0.25),
    "gossip_deferred_3_rounds": partial(gossip_rounds, kind="deferred", churn=0.25),
    "gossip_min_3_rounds": partial(gossip_rounds, kind="spread"),
    "gossip_open_3_rounds": partial(gossip_rounds, kind="open"),
    "gossip_mass": gossip_mass,
    "w5_gossip_churn_error": gossip_churn_error,
    "w6_sum_latency": sum_latency,
    "w6_sum_latency_uniform": partial(sum_latency, view=0),
    "late_participants": late_participants,
    "w7_spread_latency": spread_latency,
    "w8_open_latency": open_latency,
    "iteration_latency": iteration_time,
}
GOSSIP_SQL = {
    "gossip_sum_3_rounds": oracle.gossip("customer", "c_custkey", 3, "sum"),
    "gossip_sum_orders": oracle.gossip("(SELECT DISTINCT o_orderkey FROM orders) o", "o_orderkey", 3, "sum"),
    "gossip_sum_churn": oracle.gossip("customer", "c_custkey", 3, "sum", churn=0.25),
    "gossip_deferred_3_rounds": oracle.gossip("customer", "c_custkey", 3, "deferred", churn=0.25),
    "gossip_min_3_rounds": oracle.gossip("customer", "c_custkey", 3, "spread"),
    "gossip_open_3_rounds": oracle.gossip("customer", "c_custkey", 3, "open"),
    "late_participants": oracle.gossip("customer", "c_custkey", 3, "late", churn=0.25),
    "gossip_mass": "SELECT count(*)::DOUBLE AS sigma, 1.0::DOUBLE AS omega, count(*) AS participants FROM customer",
}


# ---- encryption and the whole protocol ----------------------------------------------------------------------------------


def small_key():
    return cs.keygen(192, 1, 5, 3, seed=11)


def sealed_sum_all(spark, sf_dir):
    """Sum of the sealed order profiles of all customers, opened by a threshold of shares; equals the clear sum."""
    return opened_sum(spark, seal(order_profiles(spark, sf_dir), small_key()[0]))


def sealed_sum_sql(spark, sf_dir):
    """Seal, sum and open in SQL alone: the first entry of every customer's profile, by three of five shares."""
    pk, _, shares = small_key()
    register_scheme(spark, pk, shares)
    order_profiles(spark, sf_dir).createOrReplaceTempView("order_profiles")
    return spark.sql("""
      WITH total AS (SELECT pmod(CAST(series_id AS BIGINT), 4) AS part, hsum(seal(values[0])) AS c FROM order_profiles GROUP BY 1),
      opened AS (SELECT part, map(1, unseal_part(c, 1), 3, unseal_part(c, 3), 5, unseal_part(c, 5)) AS parts FROM total)
      SELECT part, round(unseal(parts), 4) AS total FROM opened""")


def sealed_sum_by_partition(spark, sf_dir):
    """The same sealed once a task: for sizes at which sealing each record is out of reach; trusts the executors."""
    return opened_sum(spark, seal_partition_sums(order_profiles(spark, sf_dir), small_key()[0], 8))


def opened_sum(spark, sealed):
    pk, _, shares = small_key()
    total = homomorphic_sum(sealed, pk).first()["sealed"]
    rows = []
    for j, c in enumerate(total):
        c = int.from_bytes(c, "big")
        a = cs.combine([cs.partial_decrypt(c, x, pk) for x in shares[1:4]], pk)
        rows.append((j, round(cs.decode(a, 6, pk.plain), 4)))
    return spark.createDataFrame(rows, "dim int, total double")


def order_profiles(spark, sf_dir):
    """Customers by 8 stretches of order date: scaled sums of order prices."""
    o = load(spark, sf_dir, "orders", "o_custkey", "o_orderdate", "o_totalprice")
    b = F.least(F.lit(7), F.floor(F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")) / 301)).cast("int")
    s = views.to_series(o, ["o_custkey"], b, F.col("o_totalprice"), 8)
    return s.select(F.col("o_custkey").cast("string").alias("series_id"), F.transform("values", lambda x: F.round(F.least(F.lit(1.0), x / 1000000), 6)).alias("values"))


LEVELS = (0.05, 0.3, 0.6)


def sealed_run(spark, sf_dir, plain=False, **how):
    """The protocol over all customers from three flat centroids."""
    s = stored(order_profiles(spark, sf_dir).select(F.col("series_id").cast("long").alias("participant_id"), "values"), "devices")
    pk, _, shares = (cs.PlainScheme(), None, []) if plain else small_key()
    return protocol.run_protocol(s, np.array([[x] * 8 for x in LEVELS]), how.pop("privacy", PrivacyParams(epsilon=2000.0, strategy="uniform")), pk, shares, **how)


def sealed_protocol(spark, sf_dir, iterations=1, **how):
    """Released means without noise: equal to the clear means of the clusters."""
    r = sealed_run(spark, sf_dir, iterations=iterations, noiseless=True, **how)
    return spark.createDataFrame([(a, b, c, round(v, 4)) for a, b, c, v, _ in r.released], "iteration int, cluster_id int, dim int, value double")


def noisy_protocol(spark, sf_dir):
    """The plain scheme with noise for fewer shares than devices, correction and churn: what was released, counted and exchanged."""
    r = sealed_run(spark, sf_dir, plain=True, iterations=2, churn=0.1, n_shares=100, rounds=60)
    rows = [(it, i, j, v, spread, r.counted[it - 1], *r.exchanges[it - 1]) for it, i, j, v, spread in r.released]
    return spark.createDataFrame(rows, "iteration int, cluster_id int, dim int, value double, spread double, counted double, sum_rounds int, correction_rounds int, opening_rounds int")


def disclosure(spark, sf_dir):
    """Every column that devices exchanged in a run over all customers, by phase, and why it may travel."""
    r = sealed_run(spark, sf_dir, plain=True, iterations=1, rounds=45)
    return spark.createDataFrame(sorted(set(r.audit)), "phase string, field string, why string")


def local_costs(spark, sf_dir, bits=1024, k=50, n=20, repeats=10, reps_add=200):
    """Seconds on one core to seal, add, open by one share and combine one value with a real key: least, mean, most; a set of k means of n; its bytes."""
    import time

    pk, _, shares = cost_key(bits)
    values = [min(1.0, max(0.0, x)) for r in VIEWS["growth"][0](spark, sf_dir).orderBy("series_id").limit(repeats).collect() for x in r["values"][:1]]
    plain = [cs.encode(x, 6, pk.plain) for x in values]
    took: dict[str, list[float]] = {}

    def clock(name, f, times=1):
        began = time.perf_counter()
        for _ in range(times):
            out = f()
        took.setdefault(name, []).append((time.perf_counter() - began) / times)
        return out

    for a in plain:
        c = clock("encrypt", lambda a=a: pk.encrypt(a))
        d = clock("add", lambda c=c: pk.add(c, c), reps_add)
        parts = [clock("partial_open", lambda d=d, x=x: cs.partial_decrypt(d, x, pk)) for x in shares[: pk.threshold]]
        assert clock("combine", lambda parts=parts: cs.combine(parts, pk)) == 2 * a % pk.plain
    rows = [(name, min(t), sum(t) / len(t), max(t)) for name, t in took.items()]
    rows += [(f"{name}_set", *(x * k * (n + 1) for x in r)) for name, *r in rows]
    sizes = [float(x) for x in protocol.bytes_per_set(k, n, bits)]
    rows += [("bytes_plain", *[sizes[0]] * 3), ("bytes_sealed", *[sizes[1]] * 3)]
    return spark.createDataFrame(rows, "measure string, least double, mean double, most double")


_cost_keys: dict[int, tuple] = {}


def cost_key(bits):
    """A key with 5 shares, 3 of which open; made once a process."""
    if bits not in _cost_keys:
        _cost_keys[bits] = cs.keygen(bits, 1, 5, 3, seed=5)
    return _cost_keys[bits]


def collusion(spark, sf_dir):
    """What customers know if those of one nation, then of two and so on, join up against a threshold of a tenth of all."""
    c = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey").groupBy("c_nationkey").agg(F.countDistinct("c_custkey").alias("n")).orderBy("c_nationkey").collect()  # a row a nation
    everyone, known, rows = sum(r["n"] for r in c), 0, []
    for k, r in enumerate(c, 1):
        known += r["n"]
        x = noise.collusion_exposure(everyone, known, math.ceil(everyone / 10))
        rows.append((k, known, round(x["unknown_noise"], 9), x["can_open"]))
    return spark.createDataFrame(rows, "nations int, colluders long, unknown_noise double, can_open boolean")


SEALED: Q = {
    "sealed_sum_all": sealed_sum_all,
    "sealed_sum_by_partition": sealed_sum_by_partition,
    "sealed_sum_sql": sealed_sum_sql,
    "w11_sealed_protocol": sealed_protocol,
    "protocol_plain_scheme": partial(sealed_protocol, plain=True, iterations=2),
    "protocol_churn": partial(sealed_protocol, plain=True, churn=0.25, rounds=70),
    "protocol_noise_correction": noisy_protocol,
    "disclosure_audit": disclosure,
    "w9_local_costs": local_costs,
    "collusion_exposure": collusion,
}
_ORDER_SERIES = "SELECT o_custkey::VARCHAR AS series_id, list(round(least(1.0, coalesce(t, 0) / 1000000), 6) ORDER BY j) AS v FROM (SELECT DISTINCT o_custkey FROM orders) c CROSS JOIN range(0, 8) r(j) LEFT JOIN (SELECT o_custkey AS k, least(7, floor(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) / 301))::INT AS b, sum(o_totalprice) AS t FROM orders GROUP BY 1, 2) x ON k = o_custkey AND b = j GROUP BY o_custkey"
_SUM_ALL = f"SELECT (d - 1)::INT AS dim, round(sum(v[d]), 4) AS total FROM ({_ORDER_SERIES}), range(1, 9) r(d) GROUP BY d"


def protocol_sql(iterations, final=None):
    """The clear means of each iteration from the flat centroids."""
    start = "c0 AS (" + " UNION ALL ".join(f"SELECT {i}::INT AS cid, list_transform(range(0, 8), lambda j: {x}::DOUBLE) AS v" for i, x in enumerate(LEVELS)) + ")"
    final = final or " UNION ALL ".join(f"SELECT {i}::INT AS iteration, cid AS cluster_id, (d - 1)::INT AS dim, round(v[d], 4) AS value FROM c{i}, range(1, 9) r(d)" for i in range(1, iterations + 1))
    return oracle.kmeans(_ORDER_SERIES, 8, 3, iterations, final=final, start=start)


_SHIFT = "SELECT round({f}(m), 6) AS moved, {f}(m) <= 0.1 AS converged FROM (SELECT sqrt(" + _D.format(n=2).replace("a.v[j]", "(sm[j] / cnt)") + ") AS m FROM t1 JOIN c0 c USING (cid))"
CORE_SQL |= {
    "centroid_shift": first_step_sql("points", _SHIFT.format(f="max")),
    "centroid_shift_mean": first_step_sql("points", _SHIFT.format(f="avg")),
    "series_left_out": f"SELECT sum(CASE WHEN len(list_filter(v, lambda x: x > 0)) < 8 THEN 1 ELSE 0 END)::BIGINT AS left_out, count(*) AS series FROM ({_ORDER_SERIES})",
}
SEALED_SQL = {
    **dict.fromkeys(("sealed_sum_all", "sealed_sum_by_partition"), _SUM_ALL),
    "sealed_sum_sql": f"SELECT series_id::BIGINT % 4 AS part, round(sum(v[1]), 4) AS total FROM ({_ORDER_SERIES}) GROUP BY 1",
    **dict.fromkeys(("w11_sealed_protocol", "protocol_churn"), protocol_sql(1)),
    "protocol_plain_scheme": protocol_sql(2),
    "cluster_labels": protocol_sql(1, "SELECT cid AS cluster_id, c_mktsegment, count(*) AS n FROM a1 JOIN customer ON c_custkey = series_id::BIGINT GROUP BY ALL"),
    "disclosure_audit": "SELECT * FROM (VALUES " + ", ".join(f"('{phase}', '{c}', '{why}')" for phase, cols in protocol.ALLOWED.items() for c, (_, why) in cols.items()) + ") t(phase, field, why) WHERE phase <> 'correction' OR field IN ('participant_id', 'best', 'payload', 'got', 'msgs')",
    "collusion_exposure": "SELECT row_number() OVER (ORDER BY k)::INT AS nations, (sum(n) OVER (ORDER BY k))::BIGINT AS colluders, round((1 - sum(n) OVER (ORDER BY k) / sum(n) OVER ())::DOUBLE, 9) AS unknown_noise, sum(n) OVER (ORDER BY k) >= ceil(sum(n) OVER () / 10.0) AS can_open FROM (SELECT c_nationkey AS k, count(DISTINCT c_custkey) AS n FROM customer GROUP BY 1)",
}


# ---- experiments ---------------------------------------------------------------------------------------------------------

GRID = [("plain", None, None)] + [(f"{s}{'_SMA' if w else ''}", s, w) for s in ("G", "GF", "UF", "uniform") for w in (None, "on")]


def traces(spark, sf_dir, name, times, k, iterations=10, epsilon=math.log(2), grid=GRID, churns=(0.0,), runs=1, amplitude=0.01):
    """Inertia and surviving centroids of each strategy with and without smoothing, churn and repetition: one scan an iteration for all of them."""
    _, _, n, ordered = VIEWS[name]
    s = VIEWS[name][0](spark, sf_dir)
    if times > 1:
        s = Families(s, n, times, amplitude, name=name)
        full = inertia.full_of_totals(*kmeans.totals_of(s, [([0], np.zeros((1, n)))])[0])
    else:
        s = stored(s, name)
        full = inertia.full_inertia(s, n)
    plans, keys = [], []
    for run in range(1, runs + 1):
        for label, strategy, w in grid:
            for q in churns:
                if not w or ordered:
                    p = PrivacyParams(epsilon=epsilon, strategy=strategy, smoothing=default_window(n) if w else None) if strategy else None
                    plans.append(kmeans.Run(ClusterParams(k=k, max_iterations=iterations, theta=0.0, seed=run), p, churn=q, label=label, draw=seeded(f"run{run}:{label}"), ordered=ordered))
                    keys.append((label, q, run))
    rows = [(*key, x[1], x[2], x[3], x[4], full) for key, r in zip(keys, kmeans.run_together(s, plans), strict=True) for x in r.trace]
    return spark.createDataFrame(rows, "label string, churn double, run_no int, iteration int, n_centroids int, pre_inertia double, post_inertia double, full_inertia double")


def best_of(frame):
    return inertia.best_iteration(frame.withColumn("run", F.concat_ws("#", "label", "run_no")))


def points_trace(spark, sf_dir, strategy=None, times=1):
    return traces(spark, sf_dir, "points", times, 50, grid=[(strategy or "plain", strategy, None)])


def grid_check(spark, sf_dir):
    """The experiment code on points, small: three strategies, two churns, two repetitions side by side."""
    t = traces(spark, sf_dir, "points", 1, 5, 2, grid=[("plain", None, None), ("G", "G", None), ("UF", "UF", None)], churns=(0.0, 0.25), runs=2)
    return t.select("label", "churn", "run_no", "iteration", "n_centroids", *[F.round(c, 6).alias(c) for c in ("pre_inertia", "post_inertia")])


def grid_sql():
    parts = []
    for label, strategy in (("plain", None), ("G", "G"), ("UF", "UF")):
        for q in (0.0, 0.25):
            for run in (1, 2):
                eps = [bud.budget(strategy, i, math.log(2), 2) for i in (1, 2)] if strategy else None
                sql = oracle.kmeans(oracle.POINTS, 2, 5, 2, eps, run, churn=q, key=f"run{run}:{label}")
                parts.append(f"SELECT '{label}' AS label, {q}::DOUBLE AS churn, {run}::INT AS run_no, * FROM ({sql})")
    return " UNION ALL ".join(parts)


def requirements(spark, sf_dir):
    """One row for each requirement, measured: stages of a sealed run that ran as jobs over device rows, columns that may not travel, quality against the central run, messages."""
    sealed = sealed_run(spark, sf_dir, plain=True, iterations=1, rounds=45)
    allowed = {(phase, c) for phase, cols in protocol.ALLOWED.items() for c in cols}
    t = traces(spark, sf_dir, "points", 1, 50, grid=[("plain", None, None), ("G", "G", None)]).groupBy("label").agg(F.min("pre_inertia").alias("b"))
    best = {r["label"]: r["b"] for r in t.collect()}
    rows = [
        ("phases_held_by_devices", float(len({phase for phase, _, _ in sealed.audit}))),
        ("columns_not_allowed", float(sum((phase, c) not in allowed for phase, c, _ in sealed.audit))),
        ("budget_spent_share", sealed.ledger.spent / sealed.ledger.epsilon),
        ("inertia_ratio_to_plain", best["G"] / best["plain"]),
        ("messages_at_a_million", float(bounds.required_exchanges(1e6, 1, 1e-9, 1e-5))),
        ("sum_rounds", float(sealed.exchanges[0][0])),
        ("opening_rounds", float(sealed.exchanges[0][2])),
    ]
    return spark.createDataFrame(rows, "requirement string, value double")


def smart_stop(spark, sf_dir):
    """Termination by the noisy inter-cluster inertia; the centre is released once, from the run's own budget."""
    s = view(spark, sf_dir, "points")
    g = kmeans.noisy_global_center(s, 2, PrivacyParams(), 0.1, np.random.default_rng(1))
    r = kmeans.perturbed_kmeans(s, ClusterParams(k=20, theta=0.0), PrivacyParams(strategy="G"), draw=seeded(), ordered=False, center=g, spent=0.1)
    return trace_frame(spark, r)


def profiles(spark, sf_dir, **how):
    return traces(spark, sf_dir, "profile", 75, 50, **how)


def growths(spark, sf_dir, **how):
    return traces(spark, sf_dir, "growth", 60, 50, **how)


EXPERIMENTS: Q = {
    "w1_inertia_curve": profiles,
    "w1_centroid_curve": lambda s, d: profiles(s, d).select("label", "iteration", "n_centroids"),
    "w1_best_pre_post": lambda s, d: best_of(profiles(s, d)),
    "w1_repeated_runs": lambda s, d: inertia.summarise_runs(profiles(s, d, runs=10)),
    "w2_inertia_curve": growths,
    "w2_centroid_curve": lambda s, d: growths(s, d).select("label", "iteration", "n_centroids"),
    "w2_best_pre_post": lambda s, d: best_of(growths(s, d)),
    "w2_repeated_runs": lambda s, d: inertia.summarise_runs(growths(s, d, runs=10)),
    "w3_points_plain": points_trace,
    "w3_points_g": partial(points_trace, strategy="G"),
    "w3_points_gf": partial(points_trace, strategy="GF"),
    "w3_points_uf": partial(points_trace, strategy="UF"),
    "w3_replicated": partial(points_trace, strategy="G", times=10),
    "w4_churn_inertia": lambda s, d: profiles(s, d, grid=GRID[:3], churns=(0.0, 0.1, 0.25, 0.5)),
    "w13_requirements": requirements,
    "grid_check": grid_check,
    "x1_embeddings": lambda s, d: traces(s, d, "vectors", 1, 10, 5, grid=[("plain", None, None), ("uniform", "uniform", None), ("G", "G", None)], epsilon=1000.0),
    "smart_termination": smart_stop,
}
EXPERIMENTS_SQL = {"grid_check": grid_sql()}


# ---- functions, streams, reports -------------------------------------------------------------------------------------------


def sql_udtf(spark, sf_dir):
    """Ten iterations for each type of events, out of a budget of ln 2 that types share by their records."""
    register_all(spark)
    load(spark, sf_dir, "events", "event_type", "user_id").createOrReplaceTempView("events_by_type")
    return spark.sql(f"""
      SELECT event_type, users, iteration, round(eps, 9) AS eps, round(spent, 9) AS spent
      FROM (SELECT event_type, count(DISTINCT user_id) AS users, {_LN2}D * count(*) / sum(count(*)) OVER () AS part FROM events_by_type GROUP BY event_type), LATERAL budget_schedule('G', part, 10, 4)""")


def sql_udaf(spark, sf_dir):
    register_all(spark)
    load(spark, sf_dir, "embeddings", "label", "embedding").withColumn("v", F.transform("embedding", lambda x: x.cast("double"))).createOrReplaceTempView("vectors_by_label")
    return spark.sql("SELECT label, round(vec_norm(total), 4) AS norm FROM (SELECT label, vec_sum(v) AS total FROM vectors_by_label GROUP BY label)")


def vec_fns(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings", "vec_id", "embedding").withColumn("v", F.transform("embedding", lambda x: x.cast("double")))
    first = e.where("vec_id = 0").select(F.col("v").alias("w"))
    return e.crossJoin(F.broadcast(first)).select("vec_id", F.round(dot("v", "w"), 6).alias("dot"), F.round(dist2("v", "w"), 6).alias("dist2"), F.round(norm2(vec_sub(F.col("v"), F.col("w"))), 6).alias("norm2"))


def cross_nearest(spark, sf_dir):
    return assign_nearest(spark, sf_dir, "points", "sql").groupBy("cluster_id").count().withColumnRenamed("count", "n")


def sql_udf(spark, sf_dir):
    register_all(spark)
    load(spark, sf_dir, "embeddings", "vec_id", "embedding").createOrReplaceTempView("vectors_by_id")
    return spark.sql("SELECT vec_id, round(vec_norm(CAST(embedding AS array<double>)), 4) AS norm FROM vectors_by_id")


def last_values(spark, sf_dir):
    """User-days by hour, the last value of each hour; empty hours keep the one before."""
    e = load(spark, sf_dir, "events", "event_id", "user_id", "ts", "value").withColumn("day", F.date_format("ts", "yyyy-MM-dd"))
    s = views.to_series(e, ["user_id", "day"], F.hour("ts"), F.col("value"), 24, "last", "last", F.struct("ts", "event_id"))
    return s.select("user_id", "day", F.posexplode("values").alias("hour", "value")).withColumn("value", F.round("value", 6))


def growth_round_trip(spark, sf_dir):
    """Series to long rows and back."""
    back = views.implode_series(views.explode_series(VIEWS["growth"][0](spark, sf_dir)))
    return views.explode_series(back).withColumn("value", F.round("value", 6))


def sink_formats(spark, sf_dir):
    """Points written in each format, read back and summed."""
    p, out = VIEWS["points"][0](spark, sf_dir), None
    for fmt in ("parquet", "orc", "json", "csv"):
        path = keep_until_exit(spark, f"points-{fmt}")
        save_series(views.explode_series(p) if fmt == "csv" else p, path, fmt)
        schema = "series_id string, dim int, value double" if fmt == "csv" else p.schema
        back = spark.read.schema(schema).format(fmt).load(path)
        rows = (back if fmt == "csv" else views.explode_series(back)).where("dim = 0")
        one = rows.agg(F.lit(fmt).alias("format"), F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
        out = one if out is None else out.unionByName(one)
    return out


def stream_result(stream, mode):
    """All output of a stream over what is there now, gathered in the shared folder: appended, or the last whole result (complete)."""
    import uuid

    name, spark = f"stream_{uuid.uuid4().hex}", stream.sparkSession
    path, writer = keep_until_exit(spark, name), stream.writeStream.option("checkpointLocation", keep_until_exit(spark, name + "-log")).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").start(path).awaitTermination()
    else:
        how = "overwrite" if mode == "complete" else "append"
        writer.outputMode(mode).foreachBatch(lambda batch, epoch: batch.write.mode(how).parquet(path)).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def stream_sliding(spark, sf_dir):
    """Totals of two hours, every hour."""
    from private_series import streaming

    t = stream_result(streaming.sliding(streaming.event_stream(spark, sf_dir)), "complete")
    return t.select("user_id", F.date_format(F.col("window.start"), "yyyy-MM-dd HH").alias("hour"), F.round("total", 4).alias("total"))


def stream_sessions(spark, sf_dir):
    """Sessions with gaps of 30 minutes."""
    from private_series import streaming

    t = stream_result(streaming.sessions(streaming.event_stream(spark, sf_dir)), "complete")
    return t.select("user_id", F.date_format(F.col("session_window.start"), "yyyy-MM-dd HH:mm:ss").alias("started"), "n")


def stream_resends(spark, sf_dir):
    """Every record sent twice, kept once."""
    from private_series import streaming

    once = streaming.event_stream(spark, sf_dir)
    t = stream_result(streaming.without_resends(once.unionByName(streaming.event_stream(spark, sf_dir))).select("event_type", "value"), "append")
    return t.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


def stream_assign(spark, sf_dir):
    """Series that arrive as a stream, against centroids published before."""
    from private_series import streaming

    _, c = first_centroids(spark, sf_dir, "vectors")
    series = streaming.arriving(spark, "vec_id long, embedding array<float>", sf_dir, "embeddings.parquet").select(F.col("vec_id").cast("string").alias("series_id"), F.transform("embedding", lambda x: (x.cast("double") + 1) / 2).alias("values"))
    found = stream_result(streaming.assign_stream(series, list(range(len(c))), c).select("series_id", "cluster_id", "dist2"), "append")
    return found.withColumn("dist2", F.round("dist2", 6))


def stream_departures(spark, sf_dir):
    """How many records each device sent before it left or the stream ended."""
    from private_series import streaming

    t = stream_result(streaming.departures(streaming.event_stream(spark, sf_dir).select("user_id", "ts")), "update")
    return t.groupBy("user_id").agg(F.max("seen").alias("seen"))


def stream_hourly(spark, sf_dir):
    """Hourly totals of the event stream in complete mode: equal to the batch aggregate."""
    from private_series import streaming

    t = stream_result(streaming.tumbling(streaming.event_stream(spark, sf_dir)), "complete")
    return t.select("user_id", F.date_format(F.col("window.start"), "yyyy-MM-dd HH").alias("hour"), F.round("total", 4).alias("total"), "n")


OTHER: Q = {name: (lambda s, d, n=name: relational.run(s, d, n)) for name in (*relational.SAME, *relational.TWINS)} | {"rel_udtf": sql_udtf, "rel_udaf": sql_udaf, "rel_udf": sql_udf, "series_last_value": last_values, "series_round_trip": growth_round_trip, "sink_formats": sink_formats, "stream_sliding": stream_sliding, "stream_sessions": stream_sessions, "stream_resends": stream_resends, "stream_assign": stream_assign, "stream_departures": stream_departures, "rel_vec_fns": vec_fns, "rel_cross_nearest": cross_nearest, "stream_hourly": stream_hourly}
OTHER_SQL = relational.oracle() | {
    "rel_udf": "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE))), 4) AS norm FROM embeddings",
    "series_last_value": """WITH e AS (SELECT user_id, strftime(ts, '%Y-%m-%d') AS day, hour(ts)::INT AS hour, arg_max(value, (ts, event_id)) AS v FROM events GROUP BY ALL),
grid AS (SELECT DISTINCT user_id, day, j::INT AS hour FROM e, range(0, 24) t(j))
SELECT user_id, day, hour, round(coalesce(last_value(v IGNORE NULLS) OVER (PARTITION BY user_id, day ORDER BY hour), 0), 6) AS value FROM grid LEFT JOIN e USING (user_id, day, hour)""",
    "series_round_trip": oracle.long_rows(oracle.GROWTH),
    "sink_formats": "SELECT f AS format, n, total FROM (SELECT count(*) AS n, round(sum(l_quantity / 50), 4) AS total FROM lineitem), (VALUES ('parquet'), ('orc'), ('json'), ('csv')) t(f)",
    "stream_sliding": "SELECT user_id, strftime(ts - to_hours(k), '%Y-%m-%d %H') AS hour, round(sum(value), 4) AS total FROM events, range(0, 2) t(k) GROUP BY 1, 2",
    "stream_sessions": """WITH s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events))
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS started, count(*) AS n FROM s GROUP BY user_id, k""",
    "stream_resends": "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY event_type",
    "stream_assign": first_step_sql("vectors", "SELECT a.series_id, a.cid AS cluster_id, round(" + _D.format(n=64) + ", 6) AS dist2 FROM a1 a JOIN c0 c USING (cid)"),
    "stream_departures": "SELECT user_id, count(*) AS seen FROM events GROUP BY user_id",
    "rel_udtf": f"SELECT event_type, users, i::INT AS iteration, round(part / pow(2, i), 9) AS eps, round(part * (1 - 1 / pow(2, i)), 9) AS spent FROM (SELECT event_type, count(DISTINCT user_id) AS users, {_LN2} * count(*) / sum(count(*)) OVER () AS part FROM events GROUP BY 1), range(1, 11) t(i)",
    "rel_udaf": "SELECT label, round(sqrt(sum(t * t)), 4) AS norm FROM (SELECT label, d, sum(embedding[d]::DOUBLE) AS t FROM embeddings, (SELECT unnest(range(1, 65)) AS d) GROUP BY label, d) GROUP BY label",
    "rel_vec_fns": "SELECT a.vec_id, round(sum(a.x * b.x), 6) AS dot, round(sum((a.x - b.x) * (a.x - b.x)), 6) AS dist2, round(sum((a.x - b.x) * (a.x - b.x)), 6) AS norm2 FROM (SELECT vec_id, d, embedding[d]::DOUBLE AS x FROM embeddings, (SELECT unnest(range(1, 65)) AS d)) a JOIN (SELECT d, embedding[d]::DOUBLE AS x FROM embeddings, (SELECT unnest(range(1, 65)) AS d) WHERE vec_id = 0) b USING (d) GROUP BY a.vec_id",
    "rel_cross_nearest": first_step_sql("points", "SELECT cid AS cluster_id, count(*) AS n FROM a1 GROUP BY cid"),
    "stream_hourly": "SELECT user_id, strftime(ts, '%Y-%m-%d %H') AS hour, round(sum(value), 4) AS total, count(*) AS n FROM events GROUP BY 1, 2",
}


def queries() -> Q:
    return CORE | NOISE | GOSSIP | SEALED | EXPERIMENTS | OTHER


def oracle_sql() -> dict[str, str]:
    return CORE_SQL | NOISE_SQL | GOSSIP_SQL | SEALED_SQL | EXPERIMENTS_SQL | OTHER_SQL
