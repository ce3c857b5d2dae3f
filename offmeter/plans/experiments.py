"""The experiment workloads on the drive carrier: predictors by time slot, feature ablation, recall curves, parameter sweeps."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from offmeter.model import Config
from offmeter.operators import baselines, construct, features, integrate, labels, metrics
from offmeter.plans.detector import Fitted, OffMeterDetector, Pieces, _inputs, pieces_of, robust_stats
from offmeter.sources import carriers, network
from offmeter.sources.tables import cut

DELTAS_MIN = (15, 30, 60, 120, 240)
#: The drive carrier runs on its grid without noise across roads, where snapping and hidden-path matching agree.
GRID = Config(match="snap")


class Workload:
    """The pieces of one setting, cut once: training pieces of reliable taxis and test pieces with their latent truth."""

    def __init__(self, spark: SparkSession, sf_dir: str, config: Config, rush: bool = True, confusers: bool = True):
        trace, meter = carriers.drive_records(spark, sf_dir, rush, confusers), carriers.drive_meter(spark, sf_dir, rush, confusers)
        self.spark, self.config = spark, config
        self.detector = OffMeterDetector(config)
        pieces = pieces_of(trace, meter, config)
        units = cut(pieces.units.withColumn("truth", F.col("truth_share") >= 0.5))
        self.pairs, self.steps = cut(pieces.pairs), pieces.steps
        self.train = cut(self.detector.training_units(Pieces(units, self.pairs), trace, meter))
        self.test = labels.label_units(labels.split_days(units).where("part = 'test'"))

    def at(self, config: Config) -> tuple[DataFrame, DataFrame]:
        """Train and test with the slots of another time step."""
        slot = features.time_slot(delta_s=config.delta_s)
        return self.train.withColumn("slot", slot), self.test.withColumn("slot", slot)

    def fit(self, config: Config) -> Fitted:
        return OffMeterDetector(config).fit_units(self.at(config)[0], self.pairs)

    def score(self, fitted: Fitted) -> DataFrame:
        return fitted.score(Pieces(self.at(fitted.config)[1], self.pairs))


def fitted(spark: SparkSession, sf_dir: str, config: Config = GRID) -> Fitted:
    return Workload(spark, sf_dir, config).fit(config)


def scored_test(spark: SparkSession, sf_dir: str, config: Config = GRID) -> DataFrame:
    w = Workload(spark, sf_dir, config)
    return w.score(w.fit(config))


def measured(spark: SparkSession, sf_dir: str, config: Config) -> DataFrame:
    return metrics.confusion(scored_test(spark, sf_dir, config))


def unbalanced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw features without piles: how far one model on all pieces collapses to vacant."""
    config = replace(GRID, transformed=False)
    w = Workload(spark, sf_dir, config)
    stats = robust_stats(w.train, list(config.features))
    train, test = (_inputs(x, w.train.select("taxi_id"), stats, config) for x in (w.train, w.test))
    return metrics.confusion(integrate.predict(test, integrate.fit_unbalanced(train, config), config))


def _baseline(w: Workload, kind: str, config: Config, balance: bool) -> DataFrame:
    """All flattened features, cheating frequency among them as a fourth."""
    train, test = w.at(config)
    frequency = features.cheating_frequency(train)
    c = replace(config, features=(*config.features, "frequency"), transformed=False)
    stats = robust_stats(train, list(config.features))
    return baselines.baseline(kind, _inputs(train, frequency, stats, c), _inputs(test, frequency, stats, c), c, balance)


def baseline_measures(spark: SparkSession, sf_dir: str, kind: str, balance: bool = True) -> DataFrame:
    config = GRID
    return metrics.confusion(_baseline(Workload(spark, sf_dir, config), kind, config, balance))


def majority(labelled: DataFrame) -> DataFrame:
    return metrics.confusion(baselines.baseline("majority", labelled, labelled, Config()))


def _row(frame: DataFrame, **tags) -> DataFrame:
    return frame.select(*[F.lit(v).alias(k) for k, v in tags.items()], "tp", "fp", "fn", "precision", "recall")


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def ppv_by_delta(spark: SparkSession, sf_dir: str, deltas=DELTAS_MIN, kinds=("lr", "sgd", "dt", "mlp")) -> DataFrame:
    """Precision of the integrated predictor and the baselines for each time step."""
    w, parts = Workload(spark, sf_dir, GRID), []
    for minutes in deltas:
        config = replace(GRID, delta_s=60 * minutes)
        parts.append(_row(metrics.confusion(w.score(w.fit(config))), delta_min=minutes, model="integrated"))
        parts += [_row(metrics.confusion(_baseline(w, k, config, True)), delta_min=minutes, model=k) for k in kinds]
    return _union(parts)


ABLATION = [*[(f, (f,), False) for f in ("speed", "arc_chord", "curvature")], ("all", ("speed", "arc_chord", "curvature"), False), *[(f, (f,), True) for f in ("speed", "arc_chord", "curvature")], ("all", ("speed", "arc_chord", "curvature"), True), ("frequency", ("frequency",), False)]


def ppv_by_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Precision of each feature raw and weighted, of all together, and of cheating frequency alone.

    Weighted features in two forms: centred ones times the frequency ('robust'), and raw ones over a constant times it ('spread').
    """
    w = Workload(spark, sf_dir, GRID)
    settings = [(*x, "robust") for x in ABLATION] + [(*x, "spread") for x in ABLATION if x[2]]
    return _union([_row(metrics.confusion(w.score(w.fit(replace(GRID, features=f, transformed=t, scaling=how)))), features=name, transformed=t, scaling=how) for name, f, t, how in settings])


def ccdf_fitted(spark: SparkSession, sf_dir: str, eps=(0.005, 0.01, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5), gammas=(2, 5, 10, 20)) -> DataFrame:
    """Recall curves of rides built from the fitted predictor on all features, over the confidence threshold and over the run length."""
    w = Workload(spark, sf_dir, GRID)
    scored = cut(w.score(w.fit(w.config)))
    runs = metrics.truth_runs(scored)
    curve = lambda e, g: metrics.recall_ccdf(metrics.ride_recall(construct.construct_rides(scored, e, g), runs)).select(F.lit(float(e)).alias("eps"), F.lit(float(g)).alias("gamma"), "x", "share")
    return _union([*[curve(e, 1) for e in eps], *[curve(0.5, g) for g in gammas]])


def share_over_fitted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rides of the fitted predictor, and the share of them with a recall over 0.75."""
    w = Workload(spark, sf_dir, GRID)
    scored = cut(w.score(w.fit(w.config)))
    return metrics.share_over(metrics.ride_recall(construct.construct_rides(scored, w.config.eps, w.config.gamma), metrics.truth_runs(scored)))


def terminal_rides(spark: SparkSession, rides: DataFrame, steps: DataFrame) -> DataFrame:
    """Rides that leave two terminal areas, by where they end, with their share of main roads."""
    roads = carriers.grid_network(spark).select("edge_id", (F.col("road_class") == "main").cast("int").alias("main"))
    inside = steps.join(F.broadcast(roads), "edge_id", "left").withColumnRenamed("unit_seq", "u")  # the grid's roads
    r = rides.select("taxi_id", "traj_no", "ride_id", "unit_from", "unit_to", "n_units")
    j = inside.join(r, ["taxi_id", "traj_no"]).where("u between unit_from and unit_to")
    per = j.groupBy("taxi_id", "traj_no", "ride_id").agg(F.min_by("node0", "seq").alias("origin"), F.max_by("node1", "seq").alias("end"), F.first("n_units").alias("n_units"), F.avg("main").alias("main_share"))
    area = lambda c: F.when(F.col(c).isin(0, 1, 10, 11), "station").when(F.col(c).isin(88, 89, 98, 99), "port").when((F.floor(F.col(c) / 10) >= 5) & (F.col(c) % 10 >= 5), "office").otherwise("suburb")
    return per.withColumns({"origin": area("origin"), "end": area("end")}).where("origin in ('station', 'port')").groupBy("origin", "end").agg(F.count("*").alias("rides"), F.avg("main_share").alias("main_share"), F.max("n_units").alias("longest"))


def terminals_fitted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The case study on rides of the fitted predictor."""
    w = Workload(spark, sf_dir, GRID)
    return terminal_rides(spark, construct.construct_rides(w.score(w.fit(w.config)), w.config.eps, 2), w.steps)


def parameter_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Precision and recall as the threshold, the number of piles and the piece length change, one at a time, with all features."""
    w = Workload(spark, sf_dir, GRID)
    fitted_ = w.fit(GRID)
    parts = [_row(metrics.confusion(w.score(replace(fitted_, config=replace(GRID, lam=x)))), parameter="lambda", value=float(x)) for x in (0.3, 0.5, 0.7)]
    parts += [_row(metrics.confusion(w.score(w.fit(replace(GRID, n_p=x)))), parameter="n_p", value=float(x)) for x in (5, 10, 20)]
    for length in (0.5, 2.0):
        c = replace(GRID, w=length)
        other = Workload(spark, sf_dir, c)
        parts.append(_row(metrics.confusion(other.score(other.fit(c))), parameter="w", value=length))
    return _union(parts)


def losses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Precision and recall by loss and calibration, and with features that are not centred."""
    w = Workload(spark, sf_dir, GRID)
    settings = [(loss, how, replace(GRID, sgd=replace(GRID.sgd, loss=loss, calibrate=how))) for loss, how in (("log", "sigmoid"), ("hinge", "sigmoid"), ("hinge", "minmax"), ("modified_huber", "minmax"))]
    settings.append(("log", "spread", replace(GRID, scaling="spread")))
    return _union([_row(metrics.confusion(w.score(w.fit(c))), loss=loss, form=how) for loss, how, c in settings])


def every_pair(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exhaustive validation: all pairs of two occupied and two times two vacant piles are trained and validated."""
    config = replace(GRID, n_p=2, vacant_ratio=2, rounds="all")
    return fitted(spark, sf_dir, config).validation


def network_rides(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole method on the network that is no grid: records with gaps between, hidden-path matching, connected paths, rides."""
    roads, config = network.bent(spark), Config()
    trace, meter = network.bent_records(spark, sf_dir), carriers.drive_meter(spark, sf_dir)
    pieces = pieces_of(trace, meter, config, roads)
    detector = OffMeterDetector(config)
    fitted_ = detector.fit_units(cut(detector.training_units(pieces, trace, meter)), pieces.pairs)
    return fitted_.rides(pieces).select("taxi_id", "traj_no", "ride_id", "unit_from", "unit_to", "n_units", "mm")


def balanced_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The randomised training process away from taxis: a skewed label of documents from three numbers of their texts."""
    config = Config(features=("chars", "words", "lines"), transformed=False)
    d = carriers.labelled_documents(spark, sf_dir).withColumnRenamed("y", "label")
    d = cut(features.scale(d, features=config.features))
    return integrate.fit_integrated(d, spark, config, ("doc_id",))[1]
