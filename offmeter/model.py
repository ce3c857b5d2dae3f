"""Schemas, fixed values and settings of the off-meter methods."""

from __future__ import annotations

from dataclasses import dataclass, field

#: Canonical row shapes (DDL strings, declared rather than inferred).
TRACE = "taxi_id long, rec_id long, t timestamp, lat double, lon double, occupied boolean"
METER = "taxi_id long, meter_id long, st timestamp, et timestamp"
NODE = "node_id long, lat double, lon double"
EDGE = "edge_id long, src long, dst long, len_km double, road_class string"

EARTH_KM = 6371.0088
DAY_S = 86_400
#: Largest small table (rows) that is broadcast by a checked decision; beyond it joins shuffle.
BROADCAST_ROWS = 500_000

FEATURES = ("speed", "arc_chord", "curvature")


@dataclass(frozen=True)
class SgdConfig:
    """Settings of the per-feature linear models."""

    loss: str = "log"  # log, hinge, modified_huber
    rate: float = 0.5
    epochs: int = 40
    l2: float = 1e-5
    seed: int = 7
    batch: int = 32
    engine: str = "auto"  # grouped, aggregate, or by the counted rows
    group_rows: int = 100_000  # most rows of one (round, feature) that a single task trains on
    calibrate: str = "sigmoid"  # of hinge and modified_huber scores: sigmoid or minmax


@dataclass(frozen=True)
class MatchConfig:
    """Settings of the hidden-path matcher, in km."""

    sigma: float = 0.02
    beta: float = 0.05
    radius: float = 0.15
    max_candidates: int = 8  # both directions of four roads
    backward_km: float = 0.02  # a step back on one road that counts as standing


@dataclass(frozen=True)
class Config:
    """Settings of the whole detector; defaults as in the method's experiments where it gives them."""

    w: float = 1.0
    delta_s: int = 1800
    lam: float = 0.5
    n_p: int = 10
    vacant_ratio: int | str = "auto"
    eps: float | None = 0.5
    gamma: float = 1.0
    edges: str = "keep"
    max_gap_s: int | None = 1800
    label_min: float = 0.5
    transformed: bool = True
    features: tuple[str, ...] = FEATURES
    reliability: float = 0.9
    final: str = "best"
    rounds: str = "used"  # until every occupied pile was used, or all pairs
    scaling: str = "robust"  # features less their median over their spread, or spread (raw features over one constant each)
    match: str = "hmm"  # hmm, nearest, or snap (the grid carrier's nodes)
    matching: MatchConfig = field(default_factory=MatchConfig)
    seed: int = 13
    sgd: SgdConfig = field(default_factory=SgdConfig)

    @property
    def slots(self) -> int:
        return -(-DAY_S // self.delta_s)
