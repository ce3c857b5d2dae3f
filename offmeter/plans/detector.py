"""The whole method: match to a road network, fit on a labelled stretch, score pieces, construct rides."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offmeter.model import Config
from offmeter.operators import construct, features, fragment, integrate, labels, mapmatch, metering
from offmeter.operators.fragment import UNIT
from offmeter.operators.mapmatch import Network
from offmeter.sources.tables import cut


@dataclass
class Pieces:
    """Unit segments, the road pairs inside them, and the steps that they were made of."""

    units: DataFrame
    pairs: DataFrame
    steps: DataFrame | None = None


def steps_of(trajectories: DataFrame, config: Config, network: Network | None = None) -> DataFrame:
    """Trajectories matched to the network and cut into pieces: one row for each step between records.

    config.match is 'hmm' or 'nearest', whose steps follow the roads, or 'snap' for the drive carrier on its grid.
    """
    if config.match == "snap":
        steps = fragment.legs(mapmatch.match_snap(trajectories))
    elif network is None:
        raise ValueError("matching by hmm or nearest needs a network")
    else:
        steps = mapmatch.steps_on(trajectories, network, config.match, config.matching)
    return fragment.fragment(steps, config.w)


def pieces_of(trace: DataFrame, meter: DataFrame, config: Config, network: Network | None = None, locate=metering.locate_period_asof) -> Pieces:
    """Unmetered pieces with their spatial-temporal features, from steps that are materialised once.

    With hidden paths on a network that fits every worker no step is kept: the pieces themselves are made where a taxi's records
    are, materialised once, and hold their roads as path.
    """
    trajectories = metering.unmetered_trajectories(trace, meter, config.edges, config.max_gap_s, locate)
    made = mapmatch.pieces_on(trajectories, network, config.w, config.matching) if config.match == "hmm" and network else None
    if made is not None:
        units = features.with_features(cut(made), config.delta_s)
        return Pieces(units, features.pairs_in(units, *UNIT))
    steps = cut(steps_of(trajectories, config, network))
    units = features.spatial_temporal(steps, fragment.units(steps), config.delta_s)
    return Pieces(units, features.follower_pairs(fragment.unit_paths(steps)), steps)


@dataclass
class Fitted:
    config: Config
    models: list[integrate.Weights]
    frequency: DataFrame
    table: DataFrame
    stats: dict[str, tuple[float, float]]
    validation: DataFrame

    def inputs(self, units: DataFrame) -> DataFrame:
        """Scaled, and weighted by cheating frequency if the model is."""
        return _inputs(units, self.frequency, self.stats, self.config)

    def score(self, pieces: Pieces) -> DataFrame:
        """Units with likelihood, detected, fr_o, fr_v and confidence."""
        scored = integrate.predict(self.inputs(pieces.units.drop("path")), self.models, self.config)
        with_roads = features.segment_transition(scored, pieces.pairs, self.table)
        return with_roads.withColumn("confidence", construct.confidence())

    def rides(self, pieces: Pieces, **options) -> DataFrame:
        c = self.config
        return construct.construct_rides(self.score(pieces), c.eps, c.gamma, **options)


def robust_stats(rows: DataFrame, names: list[str], scaling: str = "robust") -> dict[str, tuple[float, float]]:
    """What a feature is lowered and divided by, from one aggregate: 'robust' (the median, and the quartile range over 1.349) or 'spread' (0 and that)."""
    if scaling not in ("spread", "robust"):
        raise ValueError("scaling must be spread or robust")
    row = rows.agg(F.count("*").alias("rows"), *[F.percentile_approx(f, [0.25, 0.5, 0.75], 10_000).alias(f) for f in names]).first()
    return {f: (float(q[1]) if scaling == "robust" else 0.0, float(q[2] - q[0]) / 1.349 or 1.0) if (q := row[f]) else (0.0, 1.0) for f in names}


def _scaled(units: DataFrame, stats: dict[str, tuple[float, float]]) -> DataFrame:
    """Features less the first, over the second; null stays null."""
    return units.withColumns({f: (F.col(f) - F.lit(a)) / F.lit(b) for f, (a, b) in stats.items()})


def _inputs(units: DataFrame, frequency: DataFrame, stats: dict, config: Config) -> DataFrame:
    scaled = _scaled(units, stats)
    if config.transformed:
        return features.transform_features(scaled, frequency, features=tuple(f for f in config.features if f != "frequency"))
    if "frequency" in config.features:
        return features.transform_features(scaled, frequency, features=())
    return scaled


@dataclass
class OffMeterDetector:
    """fit(trace, meter) learns from reliable taxis' pieces; what it returns scores any pieces."""

    config: Config = field(default_factory=Config)

    def training_units(self, pieces: Pieces, trace: DataFrame, meter: DataFrame) -> DataFrame:
        """Labelled pieces of reliable taxis in the training days."""
        reliable = labels.reliable_taxis(trace, meter, self.config.reliability)
        train = labels.split_days(pieces.units).where("part = 'train'").join(reliable, "taxi_id", "left_semi")
        return labels.label_units(train, self.config.label_min)

    def fit_units(self, labelled: DataFrame, pairs: DataFrame) -> Fitted:
        c = self.config
        if "path" in labelled.columns:
            table = cut(features.transition_frequency(features.pairs_in(labelled, "label"), ("label",)))
            labelled = labelled.drop("path")
        else:
            table = cut(features.transition_frequency_by_label(pairs, labelled))
        frequency = cut(features.cheating_frequency(labelled))
        base = [f for f in c.features if f != "frequency"]
        stats = robust_stats(labelled, base, c.scaling)
        models, validation = integrate.fit_integrated(_inputs(labelled, frequency, stats, c), labelled.sparkSession, c)
        return Fitted(c, models, frequency, table, stats, validation)

    def fit(self, trace: DataFrame, meter: DataFrame, network: Network | None = None) -> Fitted:
        """Learn from a trace, its meters and the road network (none is needed to snap the drive carrier)."""
        pieces = pieces_of(trace, meter, self.config, network)
        return self.fit_units(cut(self.training_units(pieces, trace, meter)), pieces.pairs)

    def with_config(self, **changes) -> OffMeterDetector:
        return OffMeterDetector(replace(self.config, **changes))


__all__ = ["Fitted", "Network", "OffMeterDetector", "Pieces", "UNIT", "pieces_of", "steps_of"]
