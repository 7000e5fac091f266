"""Completing columns with terms that enough of their members support."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.operators.pruning import RobustSignatures
from coldom.plans.durable import durable

SCALE = 10_000


def exact(share: float | str) -> int:
    """A share in ten-thousandths; decimal, since 0.25 - 5 * 0.05 must be 0."""
    return int(Decimal(str(share)) * SCALE)


def start(members: DataFrame) -> DataFrame:
    """``column_id, eq_id, n_terms, is_original, round_added`` before any round."""
    return members.select("column_id", "eq_id", "n_terms", F.lit(True).alias("is_original"), F.lit(0).alias("round_added"))


def one_round(expanded: DataFrame, frontier: DataFrame | None, eqs: DataFrame, signatures: RobustSignatures, support: int, column_support: int, number: int) -> DataFrame:
    """Classes that join in this round: supported by over ``support`` of the grown column and over ``column_support`` of the original one."""
    own = expanded if frontier is None else expanded.join(frontier, "column_id", "left_semi")
    named = signatures.of(own).where("eq_id <> nbr_id")
    known = expanded.select("column_id", F.col("eq_id").alias("nbr_id"))
    fresh = named.join(known, ["column_id", "nbr_id"], "left_anti")
    original = F.when(F.col("is_original"), F.col("n_terms")).otherwise(F.lit(0))
    voted = fresh.join(own, ["column_id", "eq_id"]).groupBy("column_id", "nbr_id").agg(F.sum("n_terms").alias("voters"), F.sum(original).alias("original_voters"))
    size = own.groupBy("column_id").agg(F.sum("n_terms").alias("size"), F.sum(original).alias("original_size"))
    enough = (SCALE * F.col("voters") > support * F.col("size")) & (SCALE * F.col("original_voters") > column_support * F.col("original_size"))
    won = voted.join(size, "column_id").where(enough).select("column_id", F.col("nbr_id").alias("eq_id"))
    return won.join(eqs.select("eq_id", "n_terms"), "eq_id").select("column_id", "eq_id", "n_terms", F.lit(False).alias("is_original"), F.lit(number).alias("round_added"))


def expand(members: DataFrame, eqs: DataFrame, signatures: RobustSignatures, support: float = 0.25, decay: float = 0.05, rounds: int | None = None, on_exhausted: str = "expanded") -> DataFrame:
    """Grow all columns round by round until none gains a class or the falling support is used up.

    ``rounds=0`` leaves columns as they are, ``rounds=1`` grows once. Only columns
    that gained something enter the next round. ``on_exhausted="original"`` gives
    back the original column if rounds ran out while it still grew.
    """
    tau, delta = exact(support), exact(decay)
    limit = rounds if rounds is not None else (-(-tau // delta) if delta > 0 else 1 << 30)
    expanded, frontier, number = durable(start(members)), None, 0
    while number < limit and tau - number * delta > 0:
        number += 1
        added = durable(one_round(expanded, frontier, eqs, signatures, tau, tau - (number - 1) * delta, number))
        if added.isEmpty():
            frontier = None
            break
        expanded = durable(expanded.unionByName(added))
        frontier = durable(added.select("column_id").distinct())
    if on_exhausted == "original" and rounds is None and frontier is not None and number:
        lost = frontier.withColumn("lost", F.lit(True))
        expanded = expanded.join(lost, "column_id", "left").where("is_original OR lost IS NULL").drop("lost")
    return expanded
