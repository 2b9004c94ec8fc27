"""Clustering, privacy, gossip and encryption: worked numbers, properties, brute force."""

import math
import random
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from private_series.core import budget as bud
from private_series.core import inertia, kmeans, noise, protocol
from private_series.core import assign as asg
from private_series.crypto import scheme as cs
from private_series.gossip import bounds, rounds
from private_series.params import ClusterParams, PrivacyParams, default_window


def test_worked_numbers():
    atom = bounds.delta_atom(0.995, 10, 24)
    assert bounds.required_exchanges(1e6, 1, 1e-12, 1 - atom) == 47
    assert bounds.failure_prob(100, 1e6, 1, 1e-9) == pytest.approx(1.8e-51, rel=0.05)
    assert noise.sum_sensitivity(24, 0, 80) == 1920 and noise.sum_sensitivity(20, 0, 50) == 1000
    assert default_window(24) == default_window(20) == 4
    assert bounds.error_bound(bounds.exchanges(1e6, 1, 1e-12, 1e-5), 1e6, 1, 1e-5) == pytest.approx(1e-12)


def test_budgets_and_ledger():
    assert [bud.budget("GF", i, 1.0) for i in (1, 4, 5, 9)] == [1 / 8, 1 / 8, 1 / 16, 1 / 32]
    assert sum(bud.budget("UF", i, 1.0) for i in range(1, 11)) == pytest.approx(1) and bud.budget("UF", 6, 1.0) == 0
    for s in ("G", "GF", "UF", "uniform"):
        ledger = bud.PrivacyLedger(1.0)
        for i in range(1, 11):
            ledger.charge(i, bud.budget(s, i, 1.0))
        assert ledger.spent <= 1 + 1e-9
    with pytest.raises(bud.OverBudget):
        ledger.charge(11, 1.0)
    bud.register_strategy("all", lambda i, e: e if i == 1 else 0.0)
    assert bud.budget("all", 1, 2.0) == 2.0
    assert bud.compose([(0.1, 0.9), (0.2, 0.9)]) == pytest.approx((0.3, 0.81))


def test_smoothing():
    v = np.array([1.0, 2, 3, 4, 5])
    assert kmeans.smooth(v, 2) == pytest.approx([8 / 3, 2, 3, 4, 10 / 3])
    assert kmeans.smooth(v, 4).mean() == pytest.approx(v.mean()) and (kmeans.smooth(v, None) == v).all()
    assert kmeans.smooth(v / 7, 2) == pytest.approx(kmeans.smooth(v, 2) / 7)


def test_post_is_pre_plus_shift():
    rng = np.random.default_rng(0)
    x, at = rng.random((300, 4)), rng.integers(0, 3, 300)
    sums, counts, sq = np.array([x[at == c].sum(0) for c in range(3)]), np.bincount(at).astype(float), np.array([(x[at == c] ** 2).sum() for c in range(3)])
    means = sums / counts[:, None]
    moved = means + rng.normal(0, 0.1, means.shape)
    pre, post = inertia.pre_inertia(sums, counts, sq), inertia.post_inertia(sums, counts, sq, moved, np.array([True] * 3))
    assert pre == pytest.approx(np.mean(((x - means[at]) ** 2).sum(1)))
    assert post == pytest.approx(pre + (counts * ((moved - means) ** 2).sum(1)).sum() / 300)
    g = x.mean(0)
    assert pre + inertia.inter_inertia(means, counts, g) == pytest.approx(np.mean(((x - g) ** 2).sum(1)))


def test_noise_shares_sum_to_laplace():
    for n in (1, 10, 1000):
        total = noise.draw_noise_share(n, 1.0, (n, 20000), np.random.default_rng(n)).sum(0)
        assert abs(total.mean()) < 0.06 and total.var() == pytest.approx(2, rel=0.1)
        assert np.mean(np.abs(total) > 1) == pytest.approx(math.exp(-1), abs=0.02)


def test_deferred_division_equals_halving():
    """In exact fractions, under churn, where exchange counts differ."""
    rnd = random.Random(3)
    a = [(Fraction(rnd.randrange(9)), Fraction(int(i == 0))) for i in range(8)]
    b = [(int(s), int(w), 0) for s, w in a]
    for _ in range(12):
        i, j = rnd.sample(range(8), 2)
        a[i] = a[j] = tuple((x + y) / 2 for x, y in zip(a[i], a[j], strict=True))
        top = max(b[i][2], b[j][2])
        lift = [tuple(v * 2 ** (top - b[k][2]) for v in b[k][:2]) for k in (i, j)]
        b[i] = b[j] = (lift[0][0] + lift[1][0], lift[0][1] + lift[1][1], top + 1)
    assert all((Fraction(s, 2**n), Fraction(w, 2**n)) == x for x, (s, w, n) in zip(a, b, strict=True))


def test_deferred_worked_example():
    vec, omega, ctr, n = [[3], [5]], [1, 0], [1, 1], [0, 0]
    protocol.sum_exchanges(vec, omega, ctr, n, cs.PlainScheme(), 1, np.random.default_rng(0))
    assert vec == [[8], [8]] and omega == [1, 1] and ctr == [2, 2] and n == [1, 1]


@pytest.mark.parametrize("s", [1, 2])
def test_encryption(s):
    pk, sk, shares = cs.keygen(96, s, 5, 3, seed=4)
    a, b = -1234, 987
    ca, cb = pk.encrypt(a % pk.plain), pk.encrypt(b)
    assert ca != pk.encrypt(a % pk.plain)
    assert cs.decode(sk.decrypt(pk.add(ca, cb), pk), 0, pk.plain) == a + b
    assert sk.decrypt(pk.scale(cb, 4), pk) == 4 * b
    parts = [cs.partial_decrypt(cb, x, pk) for x in shares]
    for pick in ((0, 1, 2), (4, 2, 0), (1, 3, 4)):
        assert cs.combine([parts[k] for k in pick], pk) == b
    with pytest.raises(ValueError):
        cs.combine(parts[:2], pk)
    with pytest.raises(ValueError):
        cs.combine([parts[0], parts[0], parts[1]], pk)
    assert str(shares[0].value) not in repr(shares[0])
    with pytest.raises(OverflowError):
        cs.check_headroom(10**6, 1.0, 6, 200, pk.plain)


def test_audit(spark):
    ok = spark.createDataFrame([], "participant_id long, f array<binary>, omega string")
    assert ("sum", "f", "ciphertext") in protocol.audit_disclosure("sum", ok.schema)
    for bad in ("participant_id long, values array<double>", "participant_id long, f array<double>"):
        with pytest.raises(ValueError):
            protocol.audit_disclosure("sum", spark.createDataFrame([], bad).schema)


def blobs(spark, n=600):
    rng = np.random.default_rng(1)
    c = np.array([[0.2, 0.2, 0.2], [0.8, 0.8, 0.8], [0.2, 0.8, 0.2]])
    x = np.clip(c[rng.integers(0, 3, n)] + rng.normal(0, 0.03, (n, 3)), 0, 1)
    return x, spark.createDataFrame([(str(i), v.tolist()) for i, v in enumerate(x)], "series_id string, values array<double>")


def test_assignment_forms_agree(spark):
    x, df = blobs(spark)
    c = x[:7]
    want = np.argmin(((x[:, None] - c[None]) ** 2).sum(2), axis=1)
    for method in ("sql", "expr", "kernel"):
        got = {int(r.series_id): r.cluster_id for r in asg.assign(df, list(range(7)), c, method).collect()}
        assert [got[i] for i in range(len(x))] == want.tolist()
    a = {r.cluster_id: r for r in asg.assign_and_total(df.repartition(5), list(range(7)), c).collect()}
    for k in range(7):
        if (want == k).any():
            assert a[k]["sum"] == pytest.approx(x[want == k].sum(0).tolist()) and a[k]["cnt"] == (want == k).sum()


def test_equal_distances_agree(spark):
    """Series on a grid lie as far from one centroid as from another; the forms and the totals settle that alike."""
    rng = np.random.default_rng(5)
    x, off = rng.integers(100, 1400, (3000, 20)), rng.integers(-90, 91, (1, 20))
    c = np.concatenate([x[:1] + off, x[:1] - off, x[:1] + off[:, ::-1], x[:1] - off[:, ::-1]]) / 1500
    x = np.concatenate([x[:1] + rng.integers(-3, 4, (3000, 1)) * (rng.random((3000, 20)) < 0.5), x]) / 1500
    df = spark.createDataFrame([(str(i), v.tolist()) for i, v in enumerate(x)], "series_id string, values array<double>").cache()
    got = {form: {r.series_id: r.cluster_id for r in asg.assign(df, [0, 1, 2, 3], c, form).collect()} for form in ("sql", "kernel")}
    assert got["kernel"] == got["sql"]
    both = [{r.cluster_id: r.cnt for r in t.collect()} for t in (asg.assign_and_total(df, [0, 1, 2, 3], c), asg.cluster_totals(asg.assign(df, [0, 1, 2, 3], c, "sql"), 20))]
    assert both[0] == both[1]


def test_kmeans_limits(spark):
    x, df = blobs(spark)
    df = df.cache()
    init, cp = x[:6], ClusterParams(k=6, max_iterations=5, theta=0.0)
    plain = kmeans.lloyd(df, cp, init)
    curve = [r[3] for r in plain.trace]
    assert all(b <= a + 1e-12 for a, b in zip(curve, curve[1:], strict=False)) and curve[0] <= inertia.full_inertia(df, 3)
    exact = kmeans.perturbed_kmeans(df, cp, PrivacyParams(epsilon=1e12, strategy="UF"), init)
    assert [r[3] for r in exact.trace] == pytest.approx(curve, abs=1e-6) and len(exact.trace) == 5
    both = kmeans.run_together(df, [kmeans.Run(cp, init=init, label="a"), kmeans.Run(cp, PrivacyParams(epsilon=1e12, strategy="UF"), init[:4], label="b"), kmeans.Run(cp, init=init, churn=0.3, label="c")])
    assert [r[3] for r in both[0].trace] == pytest.approx(curve) and both[1].trace[0][2] == 4 and both[2].trace[0][3] != both[0].trace[0][3]
    wild = kmeans.perturbed_kmeans(df, cp, PrivacyParams(epsilon=1e-3, strategy="UF"), init)
    assert wild.trace[-1][2] < 6 and protocol.is_correct(wild)
    with pytest.raises(ValueError):
        kmeans.perturbed_kmeans(df, cp, PrivacyParams(smoothing=2), init, ordered=False)


def test_empty_clusters_are_noisy_too(spark):
    """What is released doesn't show which centroids no series joined; the plain run drops them."""
    _, df = blobs(spark)
    init = np.array([[0.2, 0.2, 0.2], [0.8, 0.8, 0.8], [50.0, 50.0, 50.0]])
    asked = []

    def draw(i, ids, sums, counts, scale):
        asked.append((list(ids), counts.tolist(), sums[2].tolist()))
        return sums + 1.0, counts + 2.0

    r = kmeans.perturbed_kmeans(df, ClusterParams(k=3, max_iterations=1, theta=0.0), PrivacyParams(strategy="G"), init, draw=draw)
    assert asked[0][0] == [0, 1, 2] and asked[0][1][2] == 0 and asked[0][2] == [0, 0, 0]
    assert r.ids == [0, 1, 2] and r.centroids[2] == pytest.approx([0.5] * 3) and r.trace[0][2] == 2
    assert kmeans.lloyd(df, ClusterParams(k=3, max_iterations=1, theta=0.0), init).ids == [0, 1]


def test_center_is_charged(spark):
    _, df = blobs(spark)
    p = PrivacyParams(epsilon=1.0, strategy="UF")
    g = kmeans.noisy_global_center(df, 3, PrivacyParams(epsilon=1e9), 1e6)
    assert g == pytest.approx([0.4, 0.6, 0.4], abs=0.1)
    r = kmeans.perturbed_kmeans(df, ClusterParams(k=3, max_iterations=8, theta=0.0), p, center=g, spent=0.25)
    assert r.ledger.rows[0][2] == 0.25 and r.ledger.rows[1][2] == pytest.approx(0.15) and r.ledger.spent <= 1.0 + 1e-9


def test_series_that_take_no_part(spark):
    rows = [("a", [0.1, 0.1]), ("b", None), ("c", [0.9, None]), ("d", [0.9]), ("e", [float("nan"), 0.0]), ("f", [0.9, 0.8]), ("g", [])]
    df = spark.createDataFrame(rows, "series_id string, values array<double>")
    c = np.array([[0.0, 0.0], [1.0, 1.0]])
    for form in ("sql", "expr", "kernel"):
        got = {r.series_id: (r.cluster_id, r.dist2) for r in asg.assign(df, [0, 1], c, form).collect()}
        assert got["a"] == (0, pytest.approx(0.02)) and got["f"] == (1, pytest.approx(0.05))
        assert all(got[k] == (None, None) for k in "bcdeg")
    total = {r.cluster_id: r for r in asg.assign_and_total(df, [0, 1], c).collect()}
    assert {k: (r.cnt, r["sum"]) for k, r in total.items()} == {0: (1.0, [0.1, 0.1]), 1: (1.0, [0.9, 0.8])}
    assert {r.cluster_id: r.cnt for r in asg.cluster_totals(asg.assign(df, [0, 1], c, "expr"), 2).collect()} == {0: 1.0, 1: 1.0}
    assert tuple(asg.left_out(df, 2).first()) == (5, 7) and asg.assign(df.where("false"), [0, 1], c, "kernel").count() == 0


def test_protocol_with_correction_and_churn(spark):
    """A real key, fewer shares than devices, away devices: copies agree, devices count themselves, means are near the clear ones."""
    rng = np.random.default_rng(4)
    x = np.clip(np.array([[0.2, 0.2], [0.8, 0.7]])[rng.integers(0, 2, 40)] + rng.normal(0, 0.02, (40, 2)), 0, 1)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "participant_id long, values array<double>")
    pk, _, shares = cs.keygen(192, 1, 5, 3, seed=11)
    r = protocol.run_protocol(df, np.array([[0.0, 0.0], [1.0, 1.0]]), PrivacyParams(epsilon=1e4, strategy="uniform"), pk, shares, iterations=1, rounds=40, n_shares=30, churn=0.2, noise_seed=3)
    assert r.counted[0] == pytest.approx(40, abs=0.01) and all(e > 0 for e in r.exchanges[0])
    near = x.sum(1) < 1
    want = [*x[near].mean(0), *x[~near].mean(0)]
    assert [v for _, _, _, v, _ in r.released] == pytest.approx(want, abs=0.02) and max(s for *_, s in r.released) < 0.01
    with pytest.raises(OverflowError):
        protocol.run_protocol(df, np.array([[0.0, 0.0]]), PrivacyParams(strategy="uniform"), pk, shares, rounds=300)
    done = protocol.run_protocol(df, np.array([[0.0, 0.0], [1.0, 1.0]]), PrivacyParams(strategy="uniform"), cs.PlainScheme(), [], iterations=4, noiseless=True, theta=0.05)
    assert done.converged and len({row[0] for row in done.released}) < 4


def test_sums_come_within_the_error_counted_on(spark):
    """By default the protocol holds as many exchanges as its e_max asks for: every copy's means are the clear ones."""
    x = np.random.default_rng(6).random((900, 2))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(np.round(x, 6))], "participant_id long, values array<double>")
    r = protocol.run_protocol(df, np.array([[0.5, 0.5]]), PrivacyParams(epsilon=2000.0, strategy="uniform"), cs.PlainScheme(), [], iterations=1, noiseless=True)
    assert [v for _, _, _, v, _ in r.released] == pytest.approx(np.round(x, 6).mean(0).tolist(), rel=1e-8) and max(s for *_, s in r.released) < 1e-5
    assert r.counted[0] == pytest.approx(900, rel=1e-8)


def test_factors_from_a_table():
    """Sealing with powers of one base: opens by any shares, adds up, and no two seals of a value are alike."""
    pk, sk, shares = cs.keygen(96, 1, 5, 3, seed=4)
    sealer = cs.Sealer(pk)
    some = [sealer.encrypt(a % pk.plain) for a in (5, 5, -7)]
    assert [cs.decode(sk.decrypt(c, pk), 0, pk.plain) for c in some] == [5, 5, -7] and some[0] != some[1]
    assert cs.combine([cs.partial_decrypt(pk.add(some[0], some[2]), x, pk) for x in shares[2:]], pk) == -2 % pk.plain


def test_one_opening_serves_both_sides(monkeypatch):
    """Two copies that meet become one, so a share is applied to it once; one that is opened is not opened again."""
    pk, _, shares = cs.keygen(96, 1, 5, 3, seed=4)
    asked = []
    monkeypatch.setattr(protocol, "partial_decrypt", lambda c, s, k: asked.append(c) or (s.index, c))
    copies = [[[pk.encrypt(k)], 1, [], []] for k in (1, 2)]
    protocol.open_exchanges(copies, [1, 2], pk, {s.index: s for s in shares}, 3, np.random.default_rng(0))
    assert copies[0][:3] == copies[1][:3] and sorted(copies[0][2]) == [1, 2] and len(asked) == 2


def test_proposals_take_off_the_surplus(spark):
    """Total noise of 60 shares made for 40, less the correction of 20: the variance that the two draws have together."""
    states = spark.createDataFrame([(i, "2", "120") for i in range(4000)], "participant_id long, omega string, ctr string")
    rows = protocol.propose(states, 40, (1.0, 1.0), 1, 1, 5, 1).collect()
    fixes = np.array([r.payload for r in rows])
    assert fixes.var() == pytest.approx(2 * 20 / 40, rel=0.15) and len({r.best for r in rows}) == 4000
    none = protocol.propose(states.limit(5).withColumn("ctr", F.lit("80")), 40, (1.0, 1.0), 1, 1, 5, 1).collect()
    assert not np.any([r.payload for r in none])


def test_gossip_converges(spark, monkeypatch):
    people = spark.range(500).withColumnRenamed("id", "participant_id")
    monkeypatch.setattr(rounds, "BUCKET", 120)  # several buckets, dealt afresh
    s, held, err = rounds.fast_sum(rounds.seed_weight(people), 200, 500, rounds_per_shuffle=5, until=1e-3, exact=500.0)
    assert err <= 1e-3 and held <= 200
    m = rounds.mass(s).first()
    assert m.sigma == pytest.approx(500) and m.omega == pytest.approx(1)
    s, last = rounds.fast_spread(people.select("participant_id", F.expr("1000 - participant_id").alias("best"), F.expr("array(double(participant_id))").alias("payload")), 500, churn=0.2, payload=True)
    assert {(r.best, r.payload[0]) for r in s.collect()} == {(501, 499.0)} and 9 <= last <= 60
    for ahead in (True, False):
        s, mean = rounds.fast_open(people.select("participant_id", F.col("participant_id").alias("share_id")), 12, 500, copy_ahead=ahead, churn=0.1)
        got = s.collect()
        assert all(len(set(r.opened)) == 12 for r in got) and 5 <= mean <= 60 and max(r.msgs for r in got) < 200


def test_stream_departures_and_release(spark, tmp_path):
    from private_series import streaming

    events = streaming.event_stream(spark, "/root/testdata/sf0.001")
    def run(df, name, mode="append"):
        df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
        return spark.table(name)

    assert run(streaming.tumbling(events), "hours").count() > 0
    assert run(streaming.sessions(events), "sessions").count() > 0
    assert run(streaming.without_resends(events), "once").count() == 1000
    seen = {r.user_id: r.seen for r in run(streaming.departures(events), "left", "update").collect()}
    assert sum(seen.values()) == 1000
    spark.createDataFrame([([0.5, 0.5],)] * 10, "values array<double>").write.parquet(str(tmp_path / "in"))
    published, private = str(tmp_path / "out"), PrivacyParams(epsilon=1e6, strategy="G")

    def release(checkpoint):
        stream = spark.readStream.schema("values array<double>").parquet(str(tmp_path / "in"))
        streaming.release_batches(stream, 2, private, published, str(tmp_path / checkpoint)).awaitTermination()
        return streaming.releases(spark, published).collect()

    (first,) = release("cp")
    assert first.value == pytest.approx([0.5, 0.5], abs=0.01) and first.eps == 5e5
    assert release("lost") == [first]  # the same epoch again, without its checkpoint: nothing is drawn or charged anew


def test_late_rows_are_counted(spark, tmp_path):
    from private_series import streaming

    rows = lambda *x: spark.createDataFrame(list(x), "k long, t string, user_id long, value double").selectExpr("k AS event_id", "timestamp(t) AS ts", "user_id", "value")
    rows((1, "2024-01-01 10:00:00", 1, 1.0), (2, "2024-01-01 15:00:00", 1, 1.0)).write.parquet(str(tmp_path / "in"))
    source = spark.readStream.schema("event_id long, ts timestamp, user_id long, value double").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))

    def run():
        q = streaming.tumbling(source).writeStream.outputMode("append").format("parquet").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start(str(tmp_path / "out"))
        q.awaitTermination()
        return streaming.late_count(q)

    assert run() == 0
    rows((3, "2024-01-01 10:30:00", 1, 5.0), (4, "2024-01-01 14:30:00", 1, 5.0)).write.mode("append").parquet(str(tmp_path / "in"))
    assert run() >= 1


def test_views_are_kept_and_merged(spark):
    """Partners come from the picker's own view; views change by exchanges alone and go with the states."""
    rng, ids = np.random.default_rng(2), np.array([3, 5, 8, 9])
    views = np.array([[5, 8], [3, -1], [9, -1], [8, -1]])
    for _ in range(20):
        a, b = rounds.meet(views, ids, np.arange(4), rng)
        assert all(ids[j] in views[i] for i, j in zip(a, b, strict=True))
    rounds.merge_views(views, ids, np.array([0]), np.array([1]), rng)
    assert set(views[0]) == {5, 8} and set(views[1]) == {3, 8} and views[2].tolist() == [9, -1]
    people = spark.range(400).withColumnRenamed("id", "participant_id")
    s, _, err = rounds.fast_sum(rounds.seed_weight(people), 120, 400, rounds_per_shuffle=20, view=30, until=1e-2, exact=400.0)
    assert err <= 1e-2 and all(len(r.view) == 30 and r.participant_id not in r.view for r in s.collect())


def test_seal_checks_headroom(spark):
    from private_series.crypto.udfs import homomorphic_sum, seal

    pk, sk, _ = cs.keygen(96, 1, 3, 2, seed=4)
    df = spark.createDataFrame([("a", [1.0, 2.0]), ("b", [3.0, -4.5])], "series_id string, values array<double>")
    total = homomorphic_sum(seal(df, pk, 2), pk).first()["sealed"]
    assert [cs.decode(sk.decrypt(int.from_bytes(c, "big"), pk), 2, pk.plain) for c in total] == [4.0, -2.5]
    with pytest.raises(Exception, match="plaintext space too small"):
        seal(df, pk, 20).count()


def test_partitioned_and_bucketed_tables(spark, tmp_path):
    from private_series.sources.tables import save_bucketed, save_series

    df = spark.range(100).selectExpr("id AS k", "id % 3 AS part", "array(double(id)) AS values")
    save_series(df, str(tmp_path / "p"), partition_by=("part",))
    back = spark.read.parquet(str(tmp_path / "p"))
    assert back.where("part = 1").count() == 33 and len(list((tmp_path / "p").glob("part=*"))) == 3
    try:
        for t in ("bucketed_one", "bucketed_two"):
            save_bucketed(df, t, "k", 4)
        joined = spark.table("bucketed_one").hint("merge").join(spark.table("bucketed_two"), "k")
        assert joined.count() == 100 and "Exchange hashpartitioning(k" not in joined._jdf.queryExecution().executedPlan().toString()
    finally:
        for t in ("bucketed_one", "bucketed_two"):
            spark.sql(f"DROP TABLE IF EXISTS {t}")


def test_streams_of_tables_in_parts(spark, tmp_path):
    """A table that is a folder of parts arrives whole, as one that is a file does."""
    from private_series import streaming, workloads

    sf = "/root/testdata/sf0.001"
    for t in ("embeddings", "events"):
        spark.read.parquet(f"{sf}/{t}.parquet").repartition(3).write.parquet(str(tmp_path / f"{t}.parquet"))
    a, b = (sorted(map(tuple, workloads.queries()["stream_assign"](spark, d).collect())) for d in (sf, str(tmp_path)))
    assert a == b and len(a) == 500
    assert workloads.stream_result(streaming.event_stream(spark, str(tmp_path)), "append").count() == 1000


def test_openings_take_wide_ids_and_leave_no_states(spark):
    """Shares whose ids need 64 bits; of the states between exchanges only the last is kept."""
    from private_series.plans import stored as kept

    people = spark.range(300).selectExpr("id + 8589934592 AS participant_id")
    before = len(kept._made)
    s, _ = rounds.fast_open(people.selectExpr("participant_id", "participant_id AS share_id"), 200, 300, rounds_per_shuffle=5)
    assert all(len(set(r.opened)) == 200 and min(r.opened) >= 8589934592 for r in s.collect()) and len(kept._made) == before + 1
    state, held, _ = rounds.fast_sum(rounds.seed_weight(people), 40, 300, rounds_per_shuffle=5)
    assert held == 40 and state.count() == 300 and len(kept._made) == before + 2


def test_blocks_of_views_are_merged_alike():
    """Views merged in blocks: of everything that both sides knew, different ids, never one's own."""
    rng, n = np.random.default_rng(3), 50
    ids = np.arange(n) * 3
    views = rounds.draw_views(ids, 8, rng)
    old = [set(v) | {i} for v, i in zip(views.tolist(), ids.tolist(), strict=True)]
    a, b = rounds.match(n, rng)
    rounds.merge_views(views, ids, a, b, rng, block=7)
    for i, j in zip(a, b, strict=True):
        for k in (i, j):
            got = [x for x in views[k].tolist() if x >= 0]
            assert set(got) <= (old[i] | old[j]) - {-1, ids[k]} and len(set(got)) == len(got) == min(8, len((old[i] | old[j]) - {-1, ids[k]}))


def test_md5_of_many_messages():
    import hashlib

    from private_series.prng import md5_heads, u01_heads, u01_py

    begin, end = [b"", b"42:", b"42:17:2024-01-05:", "é:".encode() * 9, b"x" * 52, b"y" * 80], [f"{r}:{j}".encode() for r in (0, 7, 123) for j in range(12)] + [b""]
    got = md5_heads(begin, end)
    assert all(int(got[p, s]) == int.from_bytes(hashlib.md5(begin[p] + end[s]).digest()[:8]) for p in range(len(begin)) for s in range(len(end)))
    assert u01_heads([b"42:9:"], [b"3"])[0, 0] == u01_py(42, 9, 3)


@pytest.mark.parametrize("times", [1, 7, 75])
def test_families_are_the_replicated_series(spark, times):
    """The totals of families are those of the copies one by one, with churn and centroids near and on each other; so are the first centroids."""
    from private_series.core.families import Families
    from private_series.sources import views

    rng, n = np.random.default_rng(3), 24
    base = [(f"{i}:2024-01-{i % 28 + 1:02}", v.tolist()) for i, v in enumerate(np.clip(rng.normal(0.1, 0.2, (60, n)), 0, 1))]
    base += [(None, [0.5] * n), ("é", [1.0] * n), ("broken", [None] * n), ("short", [0.5] * 3), ("none", None)]
    s = spark.createDataFrame(base, "series_id string, values array<double>")
    whole = s.where("size(values) = 24 AND forall(values, x -> x is not null)")
    copies = views.replicate(whole, times, 0.01).cache()
    f = Families(s, n, times, 0.01)
    made = {}
    for r in f.rows.collect():
        for c, v in enumerate(np.frombuffer(r["copies"]).reshape(-1, n)):
            made["#".join(x for x in (r["series_id"], str(r["first"] + c)) if x is not None)] = v.tolist()
    assert made == {r["series_id"]: r["values"] for r in copies.collect()}  # bit for bit
    firsts = f.firsts(20, [1, 2])
    assert all((firsts[seed] == kmeans.init_centroids(copies, 20, seed=seed)).all() for seed in (1, 2))
    near = firsts[1][:5] + rng.normal(0, 0.002, (5, n))
    sets = [(list(range(20)), firsts[1]), (list(range(10)), np.vstack([firsts[2][:5], near])), ([4, 2, 9], np.vstack([firsts[1][0], firsts[1][0], 50 * firsts[1][1]])), ([0], np.zeros((1, n))), (list(range(20)), firsts[1])]
    from private_series.prng import u01

    seen = copies.withColumn("away", u01(F.lit("7:2"), F.col("series_id")))
    for shares in ([0.0] * 5, [0.0, 0.25, 0.5, 0.1, 0.5]):
        a = kmeans.totals_of(f, sets, [("7:2", q) if q else None for q in shares])
        b = kmeans.totals_of(seen, sets, [("away", q) if q else None for q in shares])
        for x, y in zip(a, b, strict=True):
            assert (x[1] == y[1]).all()
            assert np.allclose(x[0], y[0], rtol=1e-9, atol=1e-9) and np.allclose(x[2], y[2], rtol=1e-9, atol=1e-9)
    assert inertia.full_of_totals(*a[3]) > 0
    assert inertia.full_of_totals(*kmeans.totals_of(f, [([0], np.zeros((1, n)))])[0]) == pytest.approx(inertia.full_inertia(copies, n), rel=1e-9)


def test_sum_latency_takes_every_population(spark, monkeypatch):
    """Customers, orders, lines and a million ids, with views as without."""
    from private_series import workloads

    monkeypatch.setattr(rounds, "fast_sum", lambda state, *a, **how: (state, 1, how["until"] / 2))
    for view in (30, 0):
        got = workloads.sum_latency(spark, "/root/testdata/sf0.001", view).collect()
        assert [r.participants for r in got[::4]] == ["customer", "orders", "lineitem", "million"] and got[-1].population == 1_000_000


def test_sum_latency_keeps_one_state(spark, monkeypatch):
    """A run that goes on to the next error takes the views with it and leaves no earlier state; its views read as lists."""
    from private_series import workloads
    from private_series.plans import stored as kept

    people = spark.range(150).selectExpr("id * 8589934592 AS participant_id")
    monkeypatch.setattr(workloads, "populations", lambda *a: [("some", people, 150)])
    before = len(kept._made)
    got = workloads.sum_latency(spark, "/root/testdata/sf0.001").collect()
    assert len(got) == 4 and all(r.error <= r.target for r in got) and len(kept._made) == before + 1
    s, _, _ = rounds.fast_sum(rounds.seed_weight(people), 10, 150, rounds_per_shuffle=5, view=7)
    again, held, _ = rounds.fast_sum(s, 5, 150, rounds_per_shuffle=5, view=7, epoch=10)
    assert held == 5 and all(len(set(r.view)) == 7 and r.participant_id not in r.view and min(r.view) >= 0 for r in again.collect())


def test_views_by_number():
    """Participants of a bucket have the first numbers, others those after, empty places stay; numbers lead back to ids; packed rows come back."""
    rng = np.random.default_rng(4)
    ids = np.sort(rng.choice(10**12, 40, replace=False))
    views = rng.choice(np.concatenate([ids, rng.integers(10**12, 10**13, 60), [-1]]), (40, 9))
    at, names = rounds.numbered(views, ids)
    assert (names[at] == views).all() and (names[:40] == ids).all() and ((at < 0) == (views == -1)).all()
    assert (((at >= 0) & (at < 40)) == np.isin(views, ids)).all()
    assert (rounds.packed_rows(rounds.packed(views).slice(3), 9) == views[3:]).all()
    on, here = np.arange(0, 40, 2), (at >= 0) & (at < 40)
    a, b = rounds.pick_partners(np.where(here, at, 0)[on], here[on], 40, on, rng, block=7)
    assert len(a) and len(set(a) | set(b)) == 2 * len(a) and set(a) | set(b) <= set(on) and all(j in at[i] for i, j in zip(a, b, strict=True))


@pytest.mark.parametrize(("ahead", "least"), [(True, 0), (False, 0), (True, -1)])
def test_openings_by_stem_and_tail(ahead, least):
    """Stems and tails hold what whole lists would, and with copies that replace each other only the last shares stay in tails."""
    from private_series.gossip.opening import Openings, binaries, numbers

    rng, n, tau = np.random.default_rng(6), 400, 150
    share = np.arange(n, dtype=np.int32) if least == 0 else (np.arange(n) % 390).astype(np.int32)  # some shares twice
    o, lists = Openings(share, np.zeros(n, np.int64), np.empty(0, np.int32), np.zeros(n, np.int64), {}, tau), [[] for _ in range(n)]
    for r in range(1, 400):
        on = np.flatnonzero(rng.random(n) >= 0.1)
        a, b = (on[x] for x in rounds.match(len(on), rng))
        busy = (o.size[a] < tau) | (o.size[b] < tau)
        a, b = a[busy], b[busy]
        first = o._before(a, b)
        o.exchange(a, b, ahead)
        for x, y, f in zip(a.tolist(), b.tolist(), first.tolist(), strict=True):
            if ahead:
                won = x if f else y
                assert len(lists[won]) == max(len(lists[x]), len(lists[y]))
                lists[x], lists[y] = list(lists[won]), list(lists[won])
            for side in (x, y):
                for s in (share[x], share[y]):
                    if len(lists[side]) < tau and s not in lists[side]:
                        lists[side].append(s)
        if ahead and r % 16 == 0:
            o.settle()
        if r % 50 == 0:  # dealt again
            names, tails, each = o.columns()
            stems = dict(zip(each, o.stems, strict=True))
            assert not ahead or o.tail.shape[1] < 70
            o = Openings(share, names, *numbers(tails, np.int32), stems, tau)
        assert [o.stems[k].tolist() + t[:m].tolist() for k, t, m in zip(o.root, o.tail, o.length, strict=True)] == lists
    assert all(len(set(x)) == tau for x in lists)
    assert numbers(binaries([np.arange(3), np.arange(0)], np.array([3, 0])).slice(1), np.int64)[1].tolist() == [0]


def test_states_of_openings_are_short(spark, monkeypatch):
    """Between deals a participant's state holds its last shares, not all that were applied."""
    from private_series.plans import stored as kept

    monkeypatch.setattr(rounds, "BUCKET", 150)
    people = spark.range(400).withColumnRenamed("id", "participant_id")
    s, mean = rounds.fast_open(people.selectExpr("participant_id", "participant_id AS share_id"), 250, 400, rounds_per_shuffle=20)
    assert all(len(set(r.opened)) == 250 and max(r.opened) < 400 for r in s.collect()) and s.count() == 400 and mean > 200
    state = spark.read.parquet(kept._made[-1][1]).where("participant_id is not null")
    assert state.agg(F.max(F.length("tail"))).first()[0] < 4 * 250 / 2


def test_views_lead_beyond_a_bucket(spark, monkeypatch):
    """Where participants are dealt to several buckets, sums with views reach everyone; no first state is left."""
    from private_series.plans import stored as kept

    monkeypatch.setattr(rounds, "BUCKET", 120)
    people, before = spark.range(500).withColumnRenamed("id", "participant_id"), len(kept._made)
    s, _, err = rounds.fast_sum(rounds.seed_weight(people), 200, 500, rounds_per_shuffle=10, view=12, until=1e-2, exact=500.0)
    assert err <= 1e-2 and s.count() == 500 and len(kept._made) == before + 1
    first = rounds.first_views(rounds.seed_weight(people), 12, 500, 1).withColumn("view", rounds.unpacked("view", 12)).collect()
    assert all(r.participant_id not in r.view and len(x := [v for v in r.view if v >= 0]) == len(set(x)) >= 6 for r in first)
