"""Aggregation selection: which supporting cuboid a target cell is computed from."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators.lattice import candidate_supports, parents


def static_choice(mask: int, cards: list[int]) -> int:
    """The parent whose extra dimension has the fewest members (the lower bit among equals), for all cells of a cuboid."""
    options = parents(mask, len(cards))
    return min(options, key=lambda p: (cards[(p ^ mask).bit_length() - 1], p))


def static(cells: DataFrame, dims: list[str], cards: list[int], targets: list[int]) -> DataFrame:
    """target_mask, target members, support_mask, score (minus the cardinality)."""
    chosen = [(t, static_choice(t, cards)) for t in targets]
    rows = [(t, p, -float(cards[(p ^ t).bit_length() - 1])) for t, p in chosen]
    todo = F.broadcast(cells.sparkSession.createDataFrame(rows, "target_mask long, support_mask long, score double"))
    found = candidate_supports(cells, dims, targets).select("target_mask", *[f"t_{d}" for d in dims], "support_mask").distinct()
    return found.join(todo, ["target_mask", "support_mask"]).select("target_mask", *[f"t_{d}" for d in dims], "support_mask", "score")


def scored(cells: DataFrame, dims: list[str], cards: list[int], targets: list[int], weights: dict[str, float]) -> DataFrame:
    """Per cell the parent of best score.  Factors: S supports, Q their quality (column q), C cardinality, O repeated memberships.

    cells: mask, dims, n[, q].  Among equals the parent that the static scheme prefers wins.
    """
    cand = candidate_supports(cells, dims, targets)
    keys = ["target_mask", *[f"t_{d}" for d in dims]]
    root = F.sqrt(F.col("n").cast("double"))
    quality = F.sum(F.col("q") * root) / F.sum(root) if "Q" in weights else F.lit(0.0)
    per = cand.groupBy(*keys, "support_mask").agg(F.count(F.lit(1)).alias("S"), quality.alias("Q"), F.sum("n").alias("total"))
    own = cells.select(F.col("mask").alias("target_mask"), *[F.col(d).alias(f"t_{d}") for d in dims], F.col("n").alias("own_n")) if "O" in weights else None
    per = per.join(own, keys) if own is not None else per.withColumn("own_n", F.lit(0))
    bit = F.log2((F.col("support_mask") - F.col("target_mask")).cast("double")).cast("int")
    card = F.element_at(F.array(*[F.lit(c) for c in cards]), bit + 1)
    factors = {"S": F.col("S").cast("double"), "Q": F.col("Q"), "C": card.cast("double"), "O": (F.col("total") - F.col("own_n")).cast("double")}
    score = -sum((factors[f] * w for f, w in weights.items()), F.lit(0.0))
    ranked = per.withColumn("score", score).withColumn("card", card)
    best = ranked.groupBy(*keys).agg(F.min(F.struct(-F.col("score"), "card", "support_mask", "score")).alias("b"))
    return best.select(*keys, F.col("b.support_mask").alias("support_mask"), F.col("b.score").alias("score"))


def fewest_supports(cells: DataFrame, dims: list[str], cards: list[int], targets: list[int]) -> DataFrame:
    return scored(cells, dims, cards, targets, {"S": 1.0})


def best_quality(cells: DataFrame, dims: list[str], cards: list[int], targets: list[int]) -> DataFrame:
    return scored(cells, dims, cards, targets, {"Q": 1.0})
