"""Context signatures, steepest drops and signature blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def context(scored: DataFrame, eqs: DataFrame) -> DataFrame:
    """``eq_id, nbr_id, sim, nbr_terms``: all neighbours with a positive similarity, and the class itself if it has several terms."""
    back = F.col("sim_back") if "sim_back" in scored.columns else F.col("sim")
    mirrored = scored.select(F.col("a").alias("eq_id"), F.col("b").alias("nbr_id"), "sim").unionByName(scored.select(F.col("b").alias("eq_id"), F.col("a").alias("nbr_id"), back.alias("sim")))
    sized = mirrored.where("sim > 0").join(eqs.select(F.col("eq_id").alias("nbr_id"), F.col("n_terms").alias("nbr_terms")), "nbr_id")
    own = eqs.where("n_terms > 1").select("eq_id", F.col("eq_id").alias("nbr_id"), F.lit(1.0).alias("sim"), (F.col("n_terms") - 1).alias("nbr_terms"))
    return sized.select("eq_id", "nbr_id", "sim", "nbr_terms").unionByName(own)


def positions(signatures: DataFrame) -> DataFrame:
    """Signatures with ``pos`` from 1, by falling similarity and then neighbour."""
    return signatures.withColumn("pos", F.row_number().over(Window.partitionBy("eq_id").orderBy(F.desc("sim"), "nbr_id")))


def top_neighbours(signatures: DataFrame, k: int) -> DataFrame:
    """The first ``k`` of each signature; Spark prunes inside the groups before the shuffle."""
    return positions(signatures).where(F.col("pos") <= k)


def steepest_drop(df: DataFrame, keys: list[str], order: list[Column], value: str, zero_end: bool = True, tie: str = "first") -> DataFrame:
    """``df`` with ``pos`` and ``stop``, the position behind which ``value`` falls most; the end falls to 0 if ``zero_end``."""
    w = Window.partitionBy(*keys).orderBy(*order)
    after = F.lead(value).over(w)
    drop = F.round(F.col(value) - (F.coalesce(after, F.lit(0.0)) if zero_end else after), 9)
    placed = df.withColumn("pos", F.row_number().over(w)).withColumn("drop", drop)
    whole = Window.partitionBy(*keys)
    pick = F.min if tie == "first" else F.max
    at = F.when(F.col("drop") == F.max("drop").over(whole), F.col("pos"))
    return placed.withColumn("at", at).withColumn("stop", F.coalesce(pick("at").over(whole), F.max("pos").over(whole))).drop("at")


def levels(signatures: DataFrame) -> DataFrame:
    """``eq_id, sim, n, w, drop, block_no``: windows see distinct similarities only, however many neighbours share one.

    A boundary lies behind a level if its drop is at least as large as every later
    drop: what cutting at the steepest remaining drop again and again comes to.
    """
    level = signatures.groupBy("eq_id", "sim").agg(F.count("*").alias("n"), F.sum("nbr_terms").alias("w"))
    down = Window.partitionBy("eq_id").orderBy(F.desc("sim"))
    later = F.max("drop").over(down.rowsBetween(1, Window.unboundedFollowing))
    cut = (F.col("drop").isNotNull() & (F.col("drop") > 0) & (F.col("drop") >= F.coalesce(later, F.lit(0.0)))).cast("int")
    with_drop = level.withColumn("drop", F.round(F.col("sim") - F.lead("sim").over(down), 9))
    before = F.coalesce(F.sum("cut").over(down.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return with_drop.withColumn("cut", cut).withColumn("block_no", (before + 1).cast("int")).drop("cut")


def blocks(signatures: DataFrame) -> DataFrame:
    """``eq_id, block_no, nbr_id, nbr_terms, sim``."""
    numbered = levels(signatures).select("eq_id", "sim", "block_no")
    return signatures.join(numbered, ["eq_id", "sim"]).select("eq_id", "block_no", "nbr_id", "nbr_terms", "sim")


def block_stats(signatures: DataFrame) -> DataFrame:
    """``eq_id, block_no, w, n, sim_max, sim_min`` of each block, from the levels."""
    return levels(signatures).groupBy("eq_id", "block_no").agg(F.sum("w").alias("w"), F.sum("n").alias("n"), F.max("sim").alias("sim_max"), F.min("sim").alias("sim_min"))
