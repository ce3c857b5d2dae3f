"""Small examples with known answers for every method."""

import math

import pytest
from pyspark.sql import functions as F

from offmeter.functions import geo
from offmeter.model import SgdConfig
from offmeter.operators import balance, construct, features, fragment, integrate, mapmatch, metering, metrics, sgd
from offmeter.sources import network
from offmeter.sources.carriers import grid_network, grid_nodes, shifted

TRACE = "taxi_id long, rec_id long, t timestamp, lat double, lon double, occupied boolean"


def at(column="s"):
    return F.timestamp_seconds(F.lit(1_704_067_200) + F.col(column))


def trace(spark, times, occupied=None):
    rows = [(1, k, float(s), 30.0, 10.0, bool((occupied or {}).get(k, False))) for k, s in enumerate(times)]
    return spark.createDataFrame(rows, "taxi_id long, rec_id long, s double, lat double, lon double, occupied boolean").select("taxi_id", "rec_id", at().alias("t"), "lat", "lon", "occupied")


def meter(spark, spans, taxi=1):
    rows = [(taxi, k, float(a), float(b)) for k, (a, b) in enumerate(spans)]
    return spark.createDataFrame(rows, "taxi_id long, meter_id long, a double, b double").select("taxi_id", "meter_id", at("a").alias("st"), at("b").alias("et"))


def seconds(df, *columns):
    return sorted(tuple(None if r[c] is None else int(r[c].timestamp()) - 1_704_067_200 for c in columns) for r in df.collect())


LOCATE = [metering.flag_metered_exists, metering.locate_period_range, metering.locate_period_asof, metering.locate_period_days, metering.locate_period_bucket, metering.locate_period_array]


@pytest.mark.parametrize("locate", LOCATE)
def test_metered_at_boundaries(spark, locate):
    found = locate(trace(spark, [5, 10, 20, 25, 40, 50]), meter(spark, [(10, 20), (30, 40)]))
    assert [r["metered"] for r in found.orderBy("rec_id").collect()] == [False, True, True, False, True, False]


@pytest.mark.parametrize("locate", LOCATE)
def test_metered_with_overlaps_and_without_meters(spark, locate):
    t = trace(spark, [0, 7, 12, 22, 26, 30.5, 40])
    got = [r["metered"] for r in locate(t, meter(spark, [(0, 10), (5, 20), (20, 25), (30, 31)])).orderBy("rec_id").collect()]
    assert got == [True, True, True, True, False, True, False]
    assert not any(r["metered"] for r in locate(t, meter(spark, [(0, 1)], taxi=2)).collect())


def test_merge_and_periods(spark):
    m = meter(spark, [(0, 10), (5, 20), (20, 25), (30, 31)])
    assert seconds(metering.merge_meter_intervals(m), "st", "et") == [(0, 25), (30, 31)]
    assert seconds(metering.merge_meter_intervals(m, touch=False), "st", "et") == [(0, 20), (20, 25), (30, 31)]
    assert seconds(metering.periods(m).where("not metered"), "t_from", "t_to") == [(25, 30)]
    assert metering.periods(m, "keep").where("not metered").count() == 3
    assert [r["n"] for r in metering.order_meter(m).orderBy("st").collect()] == [1, 2, 3, 4]


def test_trajectory_edges(spark):
    t, m = trace(spark, [5, 10, 20, 25, 40, 50]), meter(spark, [(10, 20), (30, 40)])
    assert seconds(metering.unmetered_trajectories(t, m), "t") == [(25,)]
    assert seconds(metering.unmetered_trajectories(t, m, "keep"), "t") == [(5,), (25,), (50,)]
    split = metering.unmetered_trajectories(trace(spark, [0, 10, 500, 510]), meter(spark, [(900, 901)]), "keep", 60)
    assert split.select("traj_no").distinct().count() == 2 and split.agg(F.max("seq")).first()[0] == 2


def test_many_gaps(spark):
    """Every silence begins a trajectory, however many a period has; the next period's numbers follow on."""
    hourly = trace(spark, [3600 * k for k in range(2500)])
    one = metering.unmetered_trajectories(hourly, meter(spark, [(10**8, 10**8 + 1)]), "keep", 1800)
    assert one.select("traj_no").distinct().count() == 2500 and one.where("seq > 1").isEmpty()
    for locate in (metering.locate_period_asof, metering.locate_period_days):
        two = metering.unmetered_trajectories(hourly, meter(spark, [(3600 * 1200 - 5, 3600 * 1200 + 5)]), "keep", 1800, locate)
        assert two.select("traj_no").distinct().count() == 2499 and two.agg(F.max("traj_no")).first()[0] == 2499


def test_days_carry_state(spark):
    """A meter that runs over days covers them, and periods are counted through."""
    day = 86_400
    t, m = trace(spark, [k * day // 2 for k in range(12)]), meter(spark, [(100, 3 * day), (2 * day, 2 * day + 50), (4 * day - 10, 4 * day + 10)])
    want = [tuple(r) for r in metering.locate_period_asof(t, m).select("rec_id", "metered", "period", "periods").orderBy("rec_id").collect()]
    assert [tuple(r) for r in metering.locate_period_days(t, m).select("rec_id", "metered", "period", "periods").orderBy("rec_id").collect()] == want
    assert want[-1][3] == 2


def test_longest_run(spark):
    flags = {k: f for k, f in enumerate([1, 1, 0, 1, 1, 1, 0, 1])}
    t = metering.unmetered_trajectories(trace(spark, list(range(8)), flags), meter(spark, [(100, 101)]), "keep")
    assert sorted((r["seq_from"], r["seq_to"]) for r in metering.offmeter_runs(t).collect()) == [(1, 2), (4, 6)]
    (best,) = metering.longest_offmeter_run(t).collect()
    assert (best["seq_from"], best["seq_to"], best["n"]) == (4, 6, 3)
    assert metering.is_fraud_trajectory(t).first()["fraud"] is False
    assert metering.slice_trajectory(t, 2, 3).count() == 2
    with pytest.raises(ValueError):
        metering.slice_trajectory(t, 3, 3)


def test_plan_choice():
    pick = lambda m, s: metering.plan_locate(metering.Stats(m, s))
    assert pick(10, 0.9) is metering.locate_period_array and pick(10**9, 0.5) is metering.locate_period_days and pick(10**9, 0.001) is metering.locate_period_asof


STEPS = "taxi_id long, traj_no long, seq long, a long, b long, lat0 double, lon0 double, lat1 double, lon1 double, mm long, edge_id long, o0 boolean, o1 boolean"


def steps(spark, rows):
    return spark.createDataFrame(rows, STEPS).withColumns({"t0": F.timestamp_seconds(F.col("a") + 1_704_067_200), "t1": F.timestamp_seconds(F.col("b") + 1_704_067_200)}).drop("a", "b")


DEGREE = 1 / (geo.EARTH_KM * math.pi / 180)  # of latitude, 1 km


def corner(spark):
    """Two legs of 1 km at a right angle on the equator."""
    return steps(spark, [(1, 0, 1, 0, 60, 0.0, 0.0, 0.0, DEGREE, 10**6, 1, False, True), (1, 0, 2, 60, 120, 0.0, DEGREE, DEGREE, DEGREE, 10**6, 2, True, True)])


def test_driving_features(spark):
    s = corner(spark).withColumn("unit_seq", F.lit(0).cast("long"))
    r = features.spatial_temporal(s, fragment.units(s)).first()
    assert r["speed"] == pytest.approx(60) and r["arc_chord"] == pytest.approx(math.sqrt(2), abs=1e-5) and r["curvature"] == pytest.approx(1.744716, abs=1e-4)
    assert r["occupied_share"] == pytest.approx(2 / 3) and r["n_rec"] == 3
    straight = steps(spark, [(1, 0, k, k, k + 1, 0.0, k * DEGREE, 0.0, (k + 1) * DEGREE, 10**6, k, False, False) for k in (1, 2, 3)]).withColumn("unit_seq", F.lit(0).cast("long"))
    assert features.spatial_temporal(straight, fragment.units(straight)).first()["curvature"] == pytest.approx(0, abs=1e-9)
    assert features.curvature(straight, "interior").first()["bend"] > 1


def test_undefined_features(spark):
    loop = steps(spark, [(1, 0, 1, 0, 0, 0.0, 0.0, 0.0, 0.0, 0, None, False, False)]).withColumn("unit_seq", F.lit(0).cast("long"))
    r = features.spatial_temporal(loop, fragment.units(loop)).first()
    assert r["speed"] is None and r["arc_chord"] is None and r["curvature"] is None


def test_fragment(spark):
    s = steps(spark, [(1, 0, k, 60 * k, 60 * k + 60, 0.0, 0.0, 0.0, 0.0, 400_000, k, False, False) for k in range(6)])
    pieces = lambda **o: [r["unit_seq"] for r in fragment.fragment(s, **o).orderBy("seq").collect()]
    assert pieces() == [0, 0, 0, 1, 1, 2] and pieces(tail="drop") == [0, 0, 0, 1, 1] and pieces(w=120, by="time") == [0, 0, 1, 1, 2, 2]
    with pytest.raises(ValueError):
        fragment.fragment(s, by="colour")


def test_slots(spark):
    slot = lambda s, delta=1800: spark.sql(f"select timestamp_seconds({s}) as t").select(features.time_slot("t", "t", delta).alias("h")).first()["h"]
    assert slot(8 * 3600 - 1) == 15 and slot(8 * 3600) == 16 and slot(86_400 * 3 + 5) == 0
    assert spark.range(1).select(features.flatten_by_slot(F.lit(2.5), F.lit(1), 4).alias("v")).first()["v"] == [0, 2.5, 0, 0]


def paths(spark, *walks):
    return spark.createDataFrame([(1, k, 0, p, e) for k, w in enumerate(walks) for p, e in enumerate(w, 1)], "taxi_id long, traj_no long, unit_seq long, pos long, edge_id long")


def test_transitions(spark):
    pairs = features.follower_pairs(paths(spark, [1, 2, 3], [1, 2], [1, 3]))
    got = {(r["edge"], r["follower"]): r["fr"] for r in features.transition_frequency(pairs).collect()}
    assert got == {(1, 2): pytest.approx(2 / 3), (1, 3): pytest.approx(1 / 3), (2, 3): 1}
    unit = spark.createDataFrame([(1, 0, 0, 3), (1, 9, 0, 0)], "taxi_id long, traj_no long, unit_seq long, n_edges long")
    table = spark.createDataFrame([(1, 1, 2, 0.5), (1, 2, 3, 0.25), (0, 1, 2, 1.0)], "label int, edge long, follower long, fr double")
    first = features.segment_transition(unit, pairs, table).orderBy("traj_no").collect()
    assert first[0]["fr_o"] == 0.25 and first[0]["fr_v"] == pytest.approx(1 / 3) and first[1]["fr_o"] == 0
    assert features.segment_transition(unit, pairs, table, "transitions").orderBy("traj_no").first()["fr_o"] == 0.375


def test_cheating_frequency(spark):
    y = spark.createDataFrame([(1, 1)] * 2 + [(1, 0)] * 8 + [(2, 1)] * 2, "taxi_id long, label int")
    got = {r["taxi_id"]: r["frequency"] for r in features.cheating_frequency(y).collect()}
    assert got == {1: 0.25, 2: None}
    assert {r["taxi_id"]: r["frequency"] for r in features.cheating_frequency(y, form="share").collect()} == {1: 0.2, 2: 1.0}
    units = spark.createDataFrame([(1, 4.0), (2, 4.0), (3, 4.0)], "taxi_id long, speed double")
    assert [r["speed"] for r in features.transform_features(units, features.cheating_frequency(y), 0.5, ("speed",)).orderBy("taxi_id").collect()] == [1.0, 2.0, 2.0]


def test_integration_and_confidence(spark):
    u = spark.createDataFrame([(0.7, 0.4, 0.5)], "a double, b double, c double")
    r = integrate.integrate(u, ["a", "b", "c"], 0.5).first()
    assert r["likelihood"] == pytest.approx(0.533333, abs=1e-6) and r["detected"]
    assert spark.range(1).select(construct.confidence(F.lit(0.3), F.lit(0.1), F.lit(0.5)).alias("s")).first()["s"] == pytest.approx(0.6)


def scored(spark, n, detected, passing):
    base = spark.createDataFrame([(1, 0, k, k in detected, 1.0 if k in passing else 0.0, 10**6) for k in range(1, n + 1)], "taxi_id long, traj_no long, unit_seq long, detected boolean, confidence double, mm long")
    return base.withColumns({"t_from": shifted(F.timestamp_seconds(F.lit(0)), F.col("unit_seq")), "t_to": shifted(F.timestamp_seconds(F.lit(0)), F.col("unit_seq") + 1)})


RIDES = [
    (10, {3, 7}, {2, 4, 6, 8}, 1, [(2, 4), (6, 8)]), (10, {3, 7}, {2, 4, 6, 8}, 3, [(2, 4), (6, 8)]), (10, {3, 7}, {2, 4, 6, 8}, 4, []),
    (10, {3, 7}, {4, 5, 6}, 1, [(3, 7)]), (10, set(), set(range(11)), 1, []), (10, set(range(11)), set(), 1, [(1, 10)]), (10, {1, 10}, {2, 3, 8}, 1, [(1, 3), (10, 10)]),
]


@pytest.mark.parametrize("n, detected, passing, gamma, want", RIDES)
def test_rides(spark, n, detected, passing, gamma, want):
    s = scored(spark, n, detected, passing)
    for make in (lambda: construct.construct_rides(s, 0.5, gamma), lambda: construct.construct_rides_loop(s, 0.5, gamma)):
        assert sorted((r["unit_from"], r["unit_to"]) for r in make().collect()) == want


def test_extension_equals_search(spark):
    import random

    r = random.Random(8)
    cases, rows = {}, []
    for k in range(300):
        n = r.randint(1, 14)
        d, c = [r.random() < 0.25 for _ in range(n)], [r.random() for _ in range(n)]
        cases[k] = construct.extend_by_search(d, c, 0.5)
        rows += [(1, k, q, d[q], c[q]) for q in range(n)]
    got = construct.extend_detected(spark.createDataFrame(rows, "taxi_id long, traj_no long, unit_seq long, detected boolean, confidence double"), 0.5)
    found = {k: [] for k in cases}
    for x in got.orderBy("traj_no", "unit_seq").collect():
        found[x["traj_no"]].append(x["occupied"])
    assert found == cases


def test_length_in_km_and_longest(spark):
    s = scored(spark, 10, {1, 2, 3, 6, 7}, set())
    assert construct.construct_rides(s, 0.5, 2.5, length="km").count() == 1
    assert construct.construct_rides(s, None, 3, strict=True).count() == 0
    assert construct.construct_rides(s, 0.5, longest_only=True).first()["n_units"] == 3


def test_piles(spark):
    rows = spark.createDataFrame([(k, int(k % 20 == 0)) for k in range(1000)], "id long, label int")
    for exact in (True, False):
        piles = balance.assign_piles(rows, ("id",), 10, 19, exact)
        assert piles.count() == 1000
        sizes = {(r["label"], r["pile"]): r["count"] for r in piles.groupBy("label", "pile").count().collect()}
        if exact:
            for y, n in ((1, 10), (0, 190)):
                own = [v for (label, _), v in sizes.items() if label == y]
                assert len(own) == n and max(own) - min(own) <= 1
    assert balance.auto_ratio(rows) == 19


def test_rounds(spark):
    assert balance.expected_draws(10) == pytest.approx(29.29, abs=0.01)
    drawn = balance.draw_rounds(spark, 10, 19, 3).collect()
    assert {r["occ_pile"] for r in drawn} == set(range(10)) and len({(r["occ_pile"], r["vac_pile"]) for r in drawn}) == len(drawn)
    assert len({r["occ_pile"] for r in drawn[:-1]}) < 10
    assert balance.draw_rounds(spark, 10, 19, 3, stop="all").count() == 1900
    many = [balance.draw_rounds(spark, 10, 19, s, replace=True).count() for s in range(40)]
    assert 22 < sum(many) / len(many) < 37


@pytest.mark.parametrize("loss", ["log", "hinge", "modified_huber"])
def test_sgd_learns(loss):
    import numpy as np

    r = np.random.default_rng(1)
    f, h = r.normal(size=400), r.integers(0, 2, 400)
    y = (np.where(h == 0, f, -f) > 0).astype(float)
    w, b = sgd.sgd(f, h, y, SgdConfig(loss=loss, epochs=20), 2)
    assert w[0] > 0 > w[1] and ((w[h] * f + b > 0) == (y > 0)).mean() > 0.95


def test_sgd_engines_agree(spark):
    import numpy as np

    r = np.random.default_rng(2)
    rows = [(0, int(y), int(h), "speed", float(f)) for f, h in zip(r.normal(size=300), r.integers(0, 2, 300)) for y in [f + 0.3 * r.normal() > 0]]
    long = spark.createDataFrame(rows, "round int, label int, slot int, feature string, f double")
    config = SgdConfig(epochs=30)
    a = {(r["slot"]): r["weight"] > 0 for r in sgd.fit_grouped(long, config, 2).collect()}
    b = {(r["slot"]): r["weight"] > 0 for r in sgd.fit_aggregate(long, config, 2, 10).collect()}
    assert a == b == {0: True, 1: True}


def test_measures(spark):
    u = spark.createDataFrame([(True, True)] * 8 + [(True, False)] * 2 + [(False, True)] * 3, "detected boolean, truth boolean")
    r = metrics.confusion(u).first()
    assert r["precision"] == 0.8 and r["recall"] == pytest.approx(8 / 11)
    ride = spark.createDataFrame([(1, 0, 1, 2, 5, 4)], "taxi_id long, traj_no long, ride_id long, unit_from long, unit_to long, n_units long")
    run = spark.createDataFrame([(1, 0, 3, 8)], "taxi_id long, traj_no long, true_from long, true_to long")
    x = metrics.ride_recall(ride, run).first()
    assert x["recall_constructed"] == 0.75 and x["recall_truth"] == 0.5
    recalls = spark.createDataFrame([(1.0,), (0.8,), (0.6,), (0.5,)], "recall_constructed double")
    assert {r["x"]: r["share"] for r in metrics.recall_ccdf(recalls).collect()}[0.75] == 0.5
    assert metrics.share_over(recalls).first()["share"] == 0.5


def walks(spark, *routes):
    """Records at grid nodes, a minute apart: (taxi 1, traj k)."""
    rows = [(1, k, n, 60 * n, r * 10 + c, n % 3 == 0) for k, route in enumerate(routes, 1) for n, (r, c) in enumerate(route, 1)]
    nodes = grid_nodes(spark)
    return spark.createDataFrame(rows, "taxi_id long, traj_no long, seq long, s long, node_id long, occupied boolean").join(nodes, "node_id").withColumn("t", at()).drop("s")


BENDS = [[(0, 0), (0, 1), (0, 2), (1, 2), (2, 2), (2, 3)], [(5, 5), (4, 5), (4, 4), (4, 3), (3, 3)]]


def test_hidden_path(spark):
    """On points without noise matched steps follow the driven roads, as the snapped ones do."""
    roads, points = network.grid(spark), walks(spark, *BENDS)
    match = mapmatch.match(points, roads)
    assert match.count() == sum(map(len, BENDS)) and match.select("part").distinct().count() == 1
    snapped = fragment.fragment(fragment.legs(mapmatch.match_snap(points)))
    driven = fragment.fragment(mapmatch.steps_on(points, roads))
    both = [features.spatial_temporal(s, fragment.units(s)).orderBy("traj_no", "unit_seq").collect() for s in (snapped, driven)]
    assert len(both[0]) == len(both[1]) == 3
    for a, b in zip(*both):
        assert all(a[c] == b[c] for c in ("taxi_id", "traj_no", "unit_seq", "mm", "n_rec", "n_edges", "slot", "t_from", "t_to"))
        assert all(a[c] == pytest.approx(b[c], rel=1e-6) for c in ("speed", "arc_chord", "curvature", "occupied_share"))
    paths_ = [sorted(tuple(r) for r in fragment.unit_paths(s).select("taxi_id", "traj_no", "unit_seq", "pos", "edge_id").collect()) for s in (snapped, driven)]
    assert paths_[0] == paths_[1]
    with pytest.raises(ValueError):
        mapmatch.match(points, roads, "guess")
    with pytest.raises(ValueError):
        mapmatch.steps_on(points, roads, "snap")


def test_gaps_are_joined_by_routes(spark):
    """Records that skip nodes are joined by the shortest route; what no route joins breaks the trajectory."""
    roads = network.grid(spark)
    steps_ = mapmatch.steps_on(walks(spark, [(0, 0), (0, 2), (1, 3)], [(0, 0), (0, 1), (9, 9), (9, 8)]), roads).orderBy("traj_no", "seq").collect()
    ends = {r["edge_id"]: (r["src"], r["dst"]) for r in roads.edges.collect()}
    got = [[ends[x["edge_id"]] for x in r["route"]] for r in steps_]
    assert got[0] == [(0, 1), (1, 2)] and [len(x) for x in got] == [2, 2, 1, 1] and all(a[1] == b[0] for x in got for a, b in zip(x, x[1:]))
    assert got[1][0][0] == 2 and got[1][-1][1] == 13 and [r["traj_no"] for r in steps_] == [1, 1, 2, 3]
    assert all(r["mm"] == sum(x["mm"] for x in r["route"]) for r in steps_)


def test_viterbi_by_enumeration():
    import itertools

    import numpy as np

    r = np.random.default_rng(6)
    for _ in range(200):
        sizes = r.integers(1, 4, r.integers(1, 6))
        emit = [r.normal(size=n) for n in sizes]
        move = [np.where(r.random((a, b)) < 0.15, -np.inf, r.normal(size=(a, b))) for a, b in zip(sizes, sizes[1:])]
        score = lambda p: sum(e[k] for e, k in zip(emit, p)) + sum(m[a, b] for m, a, b in zip(move, p, p[1:]))
        best = max(itertools.product(*[range(n) for n in sizes]), key=score)
        path, n = mapmatch.viterbi(emit, move)
        assert (n == len(sizes)) == bool(np.isfinite(score(best)))
        if n == len(sizes):
            assert score(path) == pytest.approx(score(best), abs=1e-6)


def test_network_files(spark, tmp_path):
    from offmeter.sources.carriers import grid_nodes as nodes

    for fmt in ("parquet", "csv"):
        network.save_network(nodes(spark), grid_network(spark), f"{tmp_path}/{fmt}", fmt)
        read = network.load_network(spark, f"{tmp_path}/{fmt}", fmt)
        assert read.edges.count() == 360 and read.paths.count() > 1000
    with pytest.raises(ValueError):
        network.network_of(nodes(spark).where("node_id < 50"), grid_network(spark).select("edge_id", "src", "dst"))


def test_routes_end_by_themselves(spark):
    """A chain of many short roads needs many rounds; none is cut off."""
    from pyspark.sql.types import DoubleType, LongType, StructField, StructType

    chain = spark.createDataFrame([(k, k, k + 1, 0.01) for k in range(70)], StructType([StructField(c, LongType()) for c in ("edge_id", "src", "dst")] + [StructField("len_km", DoubleType())]))
    found = mapmatch.bounded_paths(chain, 0.705).where("src = 0").agg(F.max("dst").alias("far"), F.max(F.size("path")).alias("n")).first()
    assert tuple(found) == (70, 70)


def test_calibration(spark):
    z = spark.createDataFrame([(-2.0,), (0.0,), (2.0,)], "z double")
    assert [r[0] for r in z.select(sgd.calibrated(F.col("z"), "hinge", "minmax")).collect()] == [0.0, 0.5, 1.0]
    assert [round(r[0], 3) for r in z.select(sgd.calibrated(F.col("z"))).collect()] == [0.119, 0.5, 0.881]
