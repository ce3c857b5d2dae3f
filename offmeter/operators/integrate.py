"""The integrated predictor: likelihoods of the per-feature models, averaged; rounds, validation and selection."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from offmeter.model import Config, SgdConfig
from offmeter.operators.balance import assign_piles, auto_ratio, draw_rounds, group_of
from offmeter.operators.fragment import UNIT
from offmeter.operators.sgd import calibrated, fit, fit_aggregate, to_long
from offmeter.sources.tables import cut


@dataclass
class Weights:
    """Per feature: a weight for each slot and a bias.  Small and fixed in size whatever the data."""

    by_feature: dict[str, tuple[list[float], float]] = field(default_factory=dict)
    loss: str = "log"
    calibrate: str = "sigmoid"

    @classmethod
    def collect(cls, model: DataFrame, config: SgdConfig = SgdConfig()) -> dict[int, Weights]:
        """By round; rounds x features x slots rows."""
        out: dict[int, dict] = {}
        for r in sorted(model.collect(), key=lambda r: (r["round"], r["feature"], r["slot"])):  # ordered by Spark the models would be trained twice
            w, _ = out.setdefault(r["round"], {}).setdefault(r["feature"], ([], r["bias"]))
            w.append(r["weight"])
        return {k: cls(v, config.loss, config.calibrate) for k, v in out.items()}

    def likelihoods(self) -> dict[str, Column]:
        """P(occupied) by each feature as a plain expression, null where the feature is."""
        return {f: calibrated(F.element_at(F.lit(w), F.col("slot").cast("int") + 1) * F.col(f) + F.lit(b), self.loss, self.calibrate) for f, (w, b) in self.by_feature.items()}

    def likelihood(self) -> Column:
        """Their mean over the features that a piece has."""
        parts = list(self.likelihoods().values())
        held = sum((F.when(p.isNotNull(), 1).otherwise(0) for p in parts[1:]), F.when(parts[0].isNotNull(), 1).otherwise(0))
        total = sum((F.coalesce(p, F.lit(0.0)) for p in parts[1:]), F.coalesce(parts[0], F.lit(0.0)))
        return F.coalesce(F.try_divide(total, held), F.lit(0.0))


def integrate(units: DataFrame, likelihoods: list[str], lam: float = 0.5) -> DataFrame:
    """Adds likelihood (mean of the columns) and detected (at least lam)."""
    mean = sum((F.col(c) for c in likelihoods[1:]), F.col(likelihoods[0])) / len(likelihoods)
    return units.withColumn("likelihood", mean).withColumn("detected", F.col("likelihood") >= lam)


def predict(units: DataFrame, models: list[Weights], config: Config) -> DataFrame:
    """Adds likelihood and detected; several models average, or vote with final='vote'."""
    likes = [m.likelihood() for m in models]
    if config.final == "vote":
        share = sum((F.when(x >= config.lam, 1.0).otherwise(0.0) for x in likes[1:]), F.when(likes[0] >= config.lam, 1.0).otherwise(0.0)) / len(likes)
        return units.withColumn("likelihood", share).withColumn("detected", F.col("likelihood") >= 0.5)
    mean = sum(likes[1:], likes[0]) / len(likes)
    return units.withColumn("likelihood", mean).withColumn("detected", F.col("likelihood") >= config.lam)


def train_rounds(piles: DataFrame, rounds: DataFrame, config: Config) -> DataFrame:
    """A model for each round and feature, from its two piles."""
    occ = rounds.select("round", F.lit(1).alias("y"), F.col("occ_pile").cast("long").alias("p"))
    use = occ.unionByName(rounds.select("round", F.lit(0).alias("y"), F.col("vac_pile").cast("long").alias("p")))
    rows = piles.join(F.broadcast(use), (F.col("label") == F.col("y")) & (F.col("pile") == F.col("p")))
    return fit(to_long(rows, config.features, ("round", "label")), config.sgd, config.slots)


def cross_validate(piles: DataFrame, rounds: DataFrame, models: dict[int, Weights], config: Config, ratio: int = 1) -> DataFrame:
    """round, tp, detected_n, precision on the remaining groups, all rounds in one pass of the data.

    A round's own groups are its occupied pile and the whole vacant group that its vacant pile is a part of.
    """
    drawn = {r["round"]: (r["occ_pile"], r["vac_pile"]) for r in rounds.collect()}
    sums = []
    for k, m in models.items():
        o, v = drawn[k]
        outside = F.when(F.col("label") == 1, F.col("pile") != o).otherwise(group_of(F.col("pile"), ratio) != v // ratio)
        hit = outside & (m.likelihood() >= config.lam)
        sums += [F.count_if(hit & (F.col("label") == 1)).alias(f"tp_{k}"), F.count_if(hit).alias(f"n_{k}")]
    row = piles.agg(*sums)
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("round"), F.col(f"tp_{k}").alias("tp"), F.col(f"n_{k}").alias("detected_n")) for k in models])).alias("r")
    return row.select(each).select("r.*").withColumn("precision", F.try_divide("tp", "detected_n"))


def select_model(validation: DataFrame, models: dict[int, Weights], final: str = "best") -> list[Weights]:
    """'best' (highest validation precision, more hits on a tie, then the earlier round), 'last', or all for 'average' and 'vote'."""
    if final == "last":
        return [models[max(models)]]
    if final in ("average", "vote"):
        return list(models.values())
    if final != "best":
        raise ValueError("final must be best, average, last or vote")
    rank = F.struct(F.coalesce("precision", F.lit(-1.0)), "tp", -F.col("round"))
    return [models[validation.agg(F.max_by("round", rank).alias("r")).first()["r"]]]


def fit_integrated(labelled: DataFrame, spark, config: Config, keys: tuple[str, ...] = UNIT) -> tuple[list[Weights], DataFrame]:
    """Models chosen by the randomised training process, and the validation table; labelled has features, slot, label."""
    ratio = auto_ratio(labelled) if config.vacant_ratio == "auto" else config.vacant_ratio
    piles = cut(assign_piles(labelled, keys, config.n_p, ratio))
    rounds = draw_rounds(spark, config.n_p, ratio, config.seed, config.rounds)
    models = Weights.collect(train_rounds(piles, rounds, config), config.sgd)
    if not models:
        raise ValueError("no occupied or no vacant piece to learn from")
    drawn = rounds.where(F.col("round").isin(list(models)))
    validation = cut(cross_validate(piles, drawn, models, config, ratio))
    return select_model(validation, models, config.final), validation


def fit_unbalanced(labelled: DataFrame, config: Config) -> list[Weights]:
    """Without piles: one model on everything (shows the collapse to 'vacant')."""
    rows = labelled.withColumn("round", F.lit(0))
    return list(Weights.collect(fit_aggregate(to_long(rows, config.features, ("round", "label")), config.sgd, config.slots), config.sgd).values())
