"""Learning, baselines, the detector on networks, experiments and stateful streams."""

import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from offmeter.model import Config, SgdConfig
from offmeter.operators import balance, baselines, construct, integrate, sgd
from offmeter.plans import detector, experiments
from offmeter.sources import carriers, network
from offmeter.streaming import online

from .conftest import SMALL


def separable(spark, n=600, seed=1, shift=2.0):
    """Units with two features, a label that the first tells by slot, and truth."""
    r = np.random.default_rng(seed)
    y, slot = r.integers(0, 2, n), r.integers(0, 4, n)
    rows = [(1, 0, int(k), int(y[k]), int(slot[k]), float(r.normal() + shift * (2 * y[k] - 1) * (1 if slot[k] % 2 else -1)), float(r.normal()) if k % 9 else None, bool(y[k]), 0.5) for k in range(n)]
    return spark.createDataFrame(rows, "taxi_id long, traj_no long, unit_seq long, label int, slot int, speed double, arc_chord double, truth boolean, occupied_share double")


FEW = Config(delta_s=21_600, features=("speed", "arc_chord"), transformed=False, match="snap")


@pytest.mark.parametrize("kind", ["lr", "sgd", "dt", "mlp"])
def test_baselines_learn(spark, kind):
    found = baselines.baseline(kind, separable(spark), separable(spark, seed=2), FEW)
    r = found.agg(F.avg((F.col("detected") == F.col("truth")).cast("int")).alias("right"), F.min("likelihood").alias("low"), F.max("likelihood").alias("high"), F.count("*").alias("n")).first()
    assert r["right"] > 0.9 and 0 <= r["low"] <= r["high"] <= 1 and r["n"] == 600


def test_sgd_baseline_is_the_same_on_any_partitions(spark):
    train = separable(spark)
    a, b = (sgd.fit_multi(x, SgdConfig(), FEW.features, 4, steps=8) for x in (train.coalesce(1), train.repartition(7)))
    assert np.allclose(a[0], b[0], atol=1e-9) and a[1] == pytest.approx(b[1], abs=1e-9)


def test_fixed_predictors(spark):
    rows = separable(spark)
    assert baselines.baseline("sensor", rows, rows, FEW).where("not detected").count() == 0
    assert baselines.baseline("majority", rows.where("label = 0"), rows, FEW).where("detected").count() == 0
    with pytest.raises(ValueError):
        baselines.baseline("oracle", rows, rows, FEW)


@pytest.mark.parametrize("loss", ["log", "hinge", "modified_huber"])
def test_engines_agree(spark, loss):
    """Row batches in one task and aggregates over all rounds come to models that decide alike."""
    rows = separable(spark).crossJoin(spark.range(2).select(F.col("id").cast("int").alias("round")))
    long, config = sgd.to_long(rows, ("speed", "arc_chord"), ("round", "label")), SgdConfig(loss=loss)
    models = [integrate.Weights.collect(fit(long, config, 4), config) for fit in (sgd.fit_grouped, sgd.fit_aggregate)]
    assert [sorted(m) for m in models] == [[0, 1], [0, 1]]
    for m in models:
        for only in ("speed",):
            one = integrate.Weights({only: m[1].by_feature[only]}, loss)
            right = separable(spark, seed=3).select(((one.likelihood() >= 0.5) == F.col("truth")).cast("int").alias("r")).agg(F.avg("r")).first()[0]
            assert right > 0.93
    pick = lambda rows_: sgd.fit(long, replace(config, group_rows=rows_), 4).where("feature = 'speed' and round = 0").orderBy("slot").collect()
    assert pick(10**6) == sgd.fit_grouped(long, config, 4).where("feature = 'speed' and round = 0").orderBy("slot").collect() and [r["weight"] for r in pick(1)] != [r["weight"] for r in pick(10**6)]
    with pytest.raises(ValueError):
        sgd.fit(long, replace(config, engine="other"), 4)


def test_large_values_do_not_throw_weights(spark):
    f, slot, y = np.array([1e7, -2.0, 2.0, -1.0, 1.0] * 40), np.zeros(200, int), np.array([1, 0, 1, 0, 1] * 40, float)
    w, b = sgd.sgd(f, slot, y, SgdConfig(), 1)
    assert 0 < w[0] < 100 and abs(b) < 100


def test_validation_leaves_out_whole_groups(spark):
    """With two vacant piles a group, a round's rows are judged outside its occupied pile and outside its vacant group."""
    rows = [(1, p, 1.0) for p in (0, 1) for _ in range(3)] + [(0, p, 1.0 if p == 3 else -1.0) for p in range(4) for _ in range(5)]
    piles = spark.createDataFrame(rows, "label int, pile long, speed double").withColumn("slot", F.lit(0))
    rounds = spark.createDataFrame([(0, 0, 0), (1, 1, 2)], "round int, occ_pile int, vac_pile int")
    model = integrate.Weights({"speed": ([5.0], 0.0)})
    got = [tuple(r) for r in integrate.cross_validate(piles, rounds, {0: model, 1: model}, replace(FEW, features=("speed",)), 2).select("round", "tp", "detected_n").orderBy("round").collect()]
    assert got == [(0, 3, 8), (1, 3, 3)]  # pile 3 is in the group of pile 2


def test_bucket_counts_follow_the_rows(spark, monkeypatch):
    assert balance.bucket_count(10) == 64 and balance.bucket_count(64 * 250_000 + 1) == 128 and balance.bucket_count(10**12) * 250_000 >= 10**12
    rows = spark.createDataFrame([(k, int(k % 20 == 0)) for k in range(500)], "id long, label int")
    monkeypatch.setattr(balance, "BUCKET_ROWS", 2)
    piles = balance.assign_piles(rows, ("id",), 5, 19)
    assert sorted(r["count"] for r in piles.where("label = 0").groupBy("pile").count().collect()) == [5] * 95


def test_calibrated_losses(spark):
    z = spark.createDataFrame([(-3.0, 0), (0.0, 0), (3.0, 0)], "speed double, slot int")
    half = lambda w: [round(r[0], 3) for r in z.select(w.likelihood()).collect()]
    assert half(integrate.Weights({"speed": ([1.0], 0.0)}, "hinge", "minmax")) == [0.0, 0.5, 1.0]
    assert half(integrate.Weights({"speed": ([1.0], 0.0)})) == [0.047, 0.5, 0.953]


def test_features_are_not_cut(spark):
    rows = spark.createDataFrame([(1, float(x)) for x in [*range(100), 10**6]], "taxi_id long, speed double")
    for scaling, middle in (("robust", 50.0), ("spread", 0.0)):
        stats = detector.robust_stats(rows, ["speed"], scaling)
        assert stats["speed"][0] == middle and detector._scaled(rows, stats).agg(F.max("speed")).first()[0] > 10_000
    with pytest.raises(ValueError):
        detector.robust_stats(rows, ["speed"], "clipped")


def test_detector_on_a_network(spark):
    """Fit, score and construct on a network that is no grid."""
    roads, config = network.bent(spark, 1.5), Config(delta_s=86_400, n_p=3)
    trace, meter = network.bent_records(spark, SMALL), carriers.drive_meter(spark, SMALL)
    with pytest.raises(ValueError):
        detector.pieces_of(trace, meter, config)
    pieces = detector.pieces_of(trace, meter, config, roads)
    units = pieces.units.collect()
    assert len(units) > 300 and all(u["arc_chord"] is None or u["arc_chord"] >= 1 for u in units) and all(u["mm"] >= 0 for u in units)
    ends = {r["edge_id"]: (r["src"], r["dst"]) for r in roads.edges.collect()}
    assert all(ends[p["edge"]][1] == ends[p["follower"]][0] for p in pieces.pairs.collect())  # the path is connected
    fitted = detector.OffMeterDetector(config).fit(trace, meter, roads)
    scored = fitted.score(pieces).collect()
    assert len(scored) == len(units) and all(0 <= s["likelihood"] <= 1 for s in scored)
    assert fitted.rides(pieces).columns[:2] == ["taxi_id", "traj_no"]


def test_experiments(spark):
    """Curves fall in x, all pairs are validated, and every setting has a row."""
    curves = experiments.ccdf_fitted(spark, SMALL, eps=(0.05, 0.5), gammas=(2,)).collect()
    for key in {(r["eps"], r["gamma"]) for r in curves}:
        shares = [r["share"] for r in sorted(curves, key=lambda r: r["x"]) if (r["eps"], r["gamma"]) == key]
        assert len(shares) == 21 and shares == sorted(shares, reverse=True) and shares[0] == 1
    assert experiments.every_pair(spark, SMALL).count() == 8
    assert {r["loss"] for r in experiments.losses(spark, SMALL).collect()} == {"log", "hinge", "modified_huber"}


def test_rides_online_equals_rides(spark, tmp_path):
    """Pieces that come in small batches make the rides that the batch form makes."""
    r, rows = random.Random(3), []
    for traj in range(40):
        rows += [(1, traj, q, r.random() < 0.25, r.random()) for q in range(1, r.randint(2, 15))]
    scored = spark.createDataFrame(rows, "taxi_id long, traj_no long, unit_seq long, detected boolean, confidence double")
    t = F.timestamp_seconds(F.lit(1_704_067_200) + F.col("unit_seq"))
    want = construct.construct_rides(scored.withColumns({"mm": F.lit(0).cast("long"), "t_from": t, "t_to": t}), 0.5)
    over = scored.select("taxi_id", "traj_no").distinct().select("taxi_id", "traj_no", F.lit(None).cast("long").alias("unit_seq"), F.lit(False).alias("detected"), F.lit(None).cast("double").alias("confidence"))
    for k, part in enumerate([*(scored.where(f"unit_seq between {a} and {a + 3}") for a in (1, 5, 9, 13)), over]):
        part.withColumn("t", F.timestamp_seconds(F.lit(1_704_067_200 + k))).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    schema = scored.withColumn("t", t).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    columns = ["taxi_id", "traj_no", "unit_from", "unit_to", "n_units"]
    got = online.replay(online.rides_online(stream.select(*columns[:2], "unit_seq", "detected", "confidence", "t")), path=f"{tmp_path}/out")
    assert sorted(tuple(x) for x in got.select(columns).collect()) == sorted(tuple(x) for x in want.select(columns).collect())


def test_late_records_have_a_table(spark, tmp_path):
    times = [[0, 50, 100], [90, 20_000], [100, 15_000, 13_000, 30_000]]
    for k, part in enumerate(times):
        spark.createDataFrame([(10 * k + n, float(s)) for n, s in enumerate(part)], "event_id long, s double").select("event_id", F.timestamp_seconds(F.lit(1_704_067_200) + F.col("s")).alias("t")).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    stream = spark.readStream.schema("event_id long, t timestamp").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    good, late = online.with_late_table(stream, f"{tmp_path}/out", 7200)
    assert sorted(r["event_id"] for r in late.collect()) == [20] and good.count() == 8


def test_costs_by_stage(spark):
    from offmeter.operators import costs

    got = costs.stage_costs(spark, lambda: spark.range(1000, numPartitions=3).groupBy((F.col("id") % 7).alias("k")).count().collect()).collect()
    assert len(got) >= 2 and sum(r["shuffle_written"] for r in got) > 0 and max(r["tasks"] for r in got) >= 3 and all(r["run_ms"] >= 0 for r in got)
    assert costs.stage_costs(spark, lambda: None).count() == 0
