"""What keeps the work of one task bounded as tables grow, and that results do not change by it."""

import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from offmeter.model import Config, MatchConfig, SgdConfig
from offmeter.operators import construct, hidden, integrate, mapmatch, metering
from offmeter.operators.fragment import UNIT
from offmeter.plans import detector, method_queries
from offmeter.sources import carriers, network
from offmeter.sources.tables import cut
from offmeter.streaming import online

from .conftest import SMALL


def tasks_of(df):
    """The fewest partitions that the plan deals events out to by taxi."""
    return min(map(int, re.findall(r"hashpartitioning\(user_id#\d+L?, (\d+)\)", df._jdf.queryExecution().executedPlan().toString())))


def compared(df):
    return sorted(map(tuple, df.collect()), key=repr)


@pytest.mark.parametrize("name", ["reliable_taxis", "metered_asof_c2", "reliability", "sensor_disbelief"])
def test_tasks_follow_the_counted_events(spark, monkeypatch, name):
    """A thousand events at fifty a task, though the session asks for four partitions; the result is the same."""
    query = __spark_entry__.queries()[name]
    usual = compared(query(spark, SMALL))
    monkeypatch.setattr(carriers, "TASK_EVENTS", 50)
    assert tasks_of(query(spark, SMALL)) >= 20 and compared(query(spark, SMALL)) == usual


@pytest.mark.parametrize("rush", [False, True])
def test_meters_are_the_drives_first_and_last_records(spark, rush):
    """Without their records; two events at the same time leave the first with one record."""
    held = carriers.drive_records(spark, SMALL, rush).where("cls = 'M'").groupBy("taxi_id", F.col("drive").alias("meter_id")).agg(F.min("t").alias("st"), F.max("t").alias("et"))
    meter = carriers.drive_meter(spark, SMALL, rush)
    assert compared(meter) == compared(held) and "Generate" not in meter._jdf.queryExecution().executedPlan().toString()


def test_events_of_the_same_time(spark, tmp_path):
    rows = [(k, s, 1, "click", 1.0, '{"k": %d}' % (11 * k)) for k, s in enumerate((0, 100, 100, 900))]
    e = spark.createDataFrame(rows, "event_id long, s long, user_id long, event_type string, value double, props string")
    e.withColumn("ts", F.timestamp_seconds(F.col("s") + 1_704_067_200).cast("timestamp_ntz")).drop("s").write.parquet(f"{tmp_path}/events.parquet")
    found = carriers.drive_records(spark, str(tmp_path)).groupBy("drive").agg(F.min("rec_id").alias("a"), F.count("*").alias("n")).orderBy("drive").collect()
    assert [(r["a"], r["n"]) for r in found] == [(0, 3), (1000, 1), (2000, 3)]


def bent_points(spark):
    """Trajectories on the network that is no grid, some records far from any road, one of unknown place."""
    points = method_queries._bent(spark, SMALL)
    away = F.col("rec_id") % 41 == 0
    return points.withColumn("lat", F.when(F.col("rec_id") % 97 == 0, F.lit(None)).when(away, F.col("lat") + 1).otherwise(F.col("lat")))


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_paths_of_many_trajectories_at_once(spark, monkeypatch):
    """Batched matching is the joined one, row for row, where batches end inside taxis; no process by trajectory, one exchange."""
    points = cut(bent_points(spark))
    roads, seen = network.bent(spark), {}
    for rows in (hidden.ROWS, 50):
        real = hidden.match
        monkeypatch.setattr(mapmatch.hidden, "match", lambda b, r, c, n=rows, f=real: f(b, r, c, n))
        seen[rows] = compared(method_queries.plain(mapmatch.match_hmm(points, roads)))
        monkeypatch.undo()
    assert seen[50] == seen[hidden.ROWS] == compared(method_queries.plain(mapmatch.match_hmm_joined(points, roads)))
    plan = plan_of(__spark_entry__.queries()["net_match_hmm"](spark, SMALL))
    assert "MapInArrow" in plan and "CoGroups" not in plan and "hashpartitioning(taxi_id" not in plan


def test_steps_of_many_trajectories_at_once(spark, monkeypatch):
    """Steps and their numbers are those of matching, connecting and numbering by joins, where batches end inside taxis."""
    points = cut(bent_points(spark))
    roads = network.bent(spark)
    flat = lambda df: compared(df.withColumn("route", F.col("route").cast("string")))
    real = hidden.steps
    seen = {}
    for rows in (hidden.ROWS, 50):
        monkeypatch.setattr(mapmatch.hidden, "steps", lambda b, r, c, k, n=rows: real(b, r, c, k, n))
        seen[rows] = flat(mapmatch.steps_on(points, roads))
    monkeypatch.setattr(mapmatch.Network, "tables", lambda self, radius: None)
    assert len(seen[50]) > 1000 and seen[50] == seen[hidden.ROWS] == flat(mapmatch.steps_on(points, roads))


@pytest.mark.parametrize("base", [0.0, -60.0, 89.9, -89.999])
def test_candidates_are_those_of_all_roads(base):
    """Also near the poles, where longitudes are narrow: nothing within the radius is ruled out, and equal distances are in the order of edge_id."""
    rng, n, config = np.random.default_rng(5), 40, MatchConfig(max_candidates=5)
    width = min(180.0, 0.003 / np.cos(np.radians(base)))
    place = lambda k: (base + rng.uniform(-0.001, 0.001, k), rng.uniform(0, width, k))
    (a_lat, a_lon), (b_lat, b_lon), (lat, lon) = place(n), place(n), place(200)
    ends = [tuple(map(float, x)) for x in zip(a_lat, a_lon, b_lat, b_lon)]
    ends[7] = ends[3]
    keys = {(int(np.floor(y / carriers.STEP)), int(np.floor(x / carriers.STEP))) for y, x in zip(lat, lon)}
    roads = hidden.Roads.of([(k, 2 * k, 2 * k + 1, 1.0, *ends[k]) for k in range(n)], [(k, *key) for k in range(n) for key in keys], [])
    road, share, plat, plon, dist = hidden.candidates(lat, lon, roads, config)
    some = 0
    for i, (y, x) in enumerate(zip(lat, lon)):
        found = []
        for k, (y0, x0, y1, x1) in enumerate(ends):
            scale = np.cos(np.radians(y0))
            dx, dy = (x1 - x0) * scale, y1 - y0
            s = np.clip(((x - x0) * scale * dx + (y - y0) * dy) / (dx * dx + dy * dy), 0.0, 1.0)
            km = float(hidden.great_circle_km(y, x, y0 + s * dy, x0 + s * (x1 - x0)))
            if km <= config.radius:
                found.append((round(km, 9), k))
        want = [k for _, k in sorted(found)[:5]]
        some += len(want)
        assert road[i].tolist() == want + [-1] * (5 - len(want)) and np.isfinite(dist[i]).sum() == len(want)
    assert some > 200


def test_few_distances_are_computed(spark, monkeypatch):
    """Roads whose box is beyond the radius are left out before their distance is computed: at most a dozen remain for a record."""
    lat, lon = (np.array(x) for x in zip(*[(r["lat"], r["lon"]) for r in method_queries._bent(spark, SMALL).select("lat", "lon").collect()]))
    roads, sizes = network.bent(spark).tables(MatchConfig().radius), []
    real = hidden.great_circle_km
    monkeypatch.setattr(hidden, "great_circle_km", lambda *x: sizes.append(np.broadcast(*x).size) or real(*x))
    found = hidden.candidates(lat, lon, roads, MatchConfig())
    assert (found[0] >= 0).sum() > 5 * len(lat) and sum(sizes) <= 12 * len(lat)


def test_rides_by_search_read_batches(spark):
    """Batches of ten pieces, and no process by trajectory."""
    scored = cut(method_queries._standin(spark, SMALL))
    flat = lambda df: compared(df.select("taxi_id", "traj_no", "ride_id", "unit_from", "unit_to", "n_units", "mm"))
    for gamma in (1, 3):
        found = construct.construct_rides_loop(scored, 0.5, gamma, rows=10)
        assert flat(found) == flat(construct.construct_rides(scored, 0.5, gamma)) != []
    assert "MapInArrow" in plan_of(found) and "FlatMapGroups" not in plan_of(found)


def test_stream_of_rides_lets_go_of_its_state(spark, tmp_path):
    """One state a taxi while anything is open there, none once every trajectory was ended."""
    schema = "taxi_id long, traj_no long, unit_seq long, detected boolean, confidence double, t timestamp"
    one = [(x, j, u, u == 1, 0.9, 60.0 * u) for x in (1, 2) for j in range(5) for u in range(3)]
    over = [(x, j, None, False, None, 300.0) for x in (1, 2) for j in range(5)]
    query, counts = None, []
    for n, rows in enumerate((one, over)):
        frame = spark.createDataFrame(rows, schema.replace("t timestamp", "s double"))
        frame.select("taxi_id", "traj_no", "unit_seq", "detected", "confidence", F.timestamp_seconds(F.col("s") + 1_704_067_200).alias("t")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        query = online.rides_online(spark.readStream.schema(schema).parquet(f"{tmp_path}/in")).writeStream.format("parquet").option("path", f"{tmp_path}/out").option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start()
        query.awaitTermination()
        counts.append(query.lastProgress["stateOperators"][0]["numRowsTotal"])
    found = spark.read.parquet(f"{tmp_path}/out").select("taxi_id", "traj_no", "unit_from", "unit_to", "n_units")
    assert counts == [2, 0] and compared(found) == [(x, j, 0, 2, 3) for x in (1, 2) for j in range(5)]


@pytest.mark.parametrize("name", ["net_steps_hmm", "match_hmm", "match_path"])
def test_records_stay_where_their_taxi_is(spark, name):
    """Matching and joining along roads need no exchange but that of the events."""
    plan = plan_of(__spark_entry__.queries()[name](spark, SMALL))
    assert "MapInArrow" in plan and "CoGroups" not in plan and set(re.findall(r"hashpartitioning\((\w+)#", plan)) == {"user_id"}


def test_pieces_are_made_where_their_taxi_is(spark, monkeypatch):
    """Pieces and pairs are those of steps, fragments and windows by joins, where batches end inside taxis; records travel once, steps never."""
    points = cut(bent_points(spark).withColumn("occupied", F.when(F.col("rec_id") % 7 > 0, F.col("occupied"))))
    monkeypatch.setattr(metering, "unmetered_trajectories", lambda trace, *_: trace)
    roads, config, seen = network.bent(spark), Config(w=0.7), {}
    real = hidden.pieces
    for rows in (hidden.ROWS, 50):
        monkeypatch.setattr(mapmatch.hidden, "pieces", lambda b, r, p, c, w, k, n=rows: real(b, r, p, c, w, k, n))
        seen[rows] = detector.pieces_of(points, None, config, roads)
        assert seen[rows].steps is None
    monkeypatch.setattr(mapmatch.Network, "driven", lambda self, radius: None)
    joined = detector.pieces_of(points, None, config, roads)
    names = joined.units.columns
    want = joined.units.orderBy(*UNIT).collect()
    for made in seen.values():
        assert set(made.units.columns) == {*names, "path"}
        got = made.units.select(*names).orderBy(*UNIT).collect()
        assert len(got) == len(want) > 300
        for a, b in zip(got, want):
            assert [x if not isinstance(x, float) else pytest.approx(x, rel=1e-9, abs=1e-9) for x in b] == list(a)
        assert compared(made.pairs.select(*joined.pairs.columns)) == compared(joined.pairs)
    monkeypatch.undo()
    plan = plan_of(mapmatch.pieces_on(method_queries._bent(spark, SMALL), roads))
    assert "MapInArrow" in plan and set(re.findall(r"hashpartitioning\((\w+)#", plan)) == {"user_id"}


def test_roads_driven_are_listed_where_their_taxi_is(spark, monkeypatch):
    """Length and roads of each step are those of matching, connecting and numbering by joins, where batches end inside taxis; the query joins no routes."""
    points = cut(bent_points(spark))
    roads, seen = network.bent(spark), {}
    real = hidden.paths
    for rows in (hidden.ROWS, 50):
        monkeypatch.setattr(mapmatch.hidden, "paths", lambda b, r, p, c, k, n=rows: real(b, r, p, c, k, n))
        seen[rows] = compared(mapmatch.paths_on(points, roads))
    nowhere = points.withColumn("lat", F.col("lat") + 1)
    assert mapmatch.paths_on(nowhere, roads).isEmpty()
    monkeypatch.setattr(mapmatch.Network, "tables", lambda self, radius: None)
    joined = mapmatch.paths_on(points, roads)
    assert "CoGroups" in plan_of(joined) and len(seen[50]) > 1000 and seen[50] == seen[hidden.ROWS] == compared(joined)
    monkeypatch.undo()
    plan = plan_of(__spark_entry__.queries()["net_steps_hmm"](spark, SMALL))
    assert "MapInArrow" in plan and "p_roads" not in plan and "lambdafunction" not in plan


def test_models_are_trained_once(spark):
    """Collecting them needs no order by Spark, which would run the training for its sample too."""
    runs = spark.sparkContext.accumulator(0)

    def solve(pdf):
        runs.add(1)
        return pdf

    rows = [(r, f, s, 0.1 * s, 0.5) for r in (1, 0) for f in ("speed", "curvature") for s in (1, 0, 2)]
    model = spark.createDataFrame(rows, "round int, feature string, slot int, weight double, bias double")
    found = integrate.Weights.collect(model.groupBy("round", "feature").applyInPandas(solve, model.schema), SgdConfig())
    assert runs.value == 4 and found[1].by_feature == {f: ([0.0, 0.1, 0.2], 0.5) for f in ("speed", "curvature")} and list(found) == [0, 1]
