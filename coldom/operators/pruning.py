"""Robust signatures: which blocks of a signature are kept."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.operators.signatures import steepest_drop

STRATEGIES = ("first_block", "before_noise", "column_local", "none", "threshold")
LEADING = ("keep_first", "literal", "search_from_second")


def before_noise(blocks: DataFrame, leading_noise: str = "keep_first", noise_tie: str = "first") -> DataFrame:
    """Blocks before the one with most terms.

    If that is the first one, ``keep_first`` keeps just it, ``literal`` keeps
    nothing; ``search_from_second`` never takes the first one for noise.
    """
    if leading_noise not in LEADING:
        raise ValueError(f"unknown leading_noise {leading_noise!r}")
    size = blocks.groupBy("eq_id", "block_no").agg(F.sum("nbr_terms").alias("w"))
    if leading_noise == "search_from_second":
        size = size.where("block_no >= 2")
    tie = -F.col("block_no") if noise_tie == "first" else F.col("block_no")
    noise = size.groupBy("eq_id").agg(F.max(F.struct(F.col("w"), tie.alias("tie"), F.col("block_no").alias("noise_no")))["noise_no"].alias("noise_no"))
    end = {"keep_first": F.greatest("noise_no", F.lit(2)), "literal": F.col("noise_no"), "search_from_second": F.coalesce("noise_no", F.lit(2147483647))}[leading_noise]
    return blocks.join(noise, "eq_id", "left").where(F.col("block_no") < end).select(*blocks.columns)


def robust(blocks: DataFrame, strategy: str, min_sim: float = 0.5, leading_noise: str = "keep_first", noise_tie: str = "first") -> DataFrame:
    """Kept block rows of the strategies that do not look at a column."""
    if strategy == "first_block":
        return blocks.where("block_no = 1")
    if strategy == "before_noise":
        return before_noise(blocks, leading_noise, noise_tie)
    if strategy == "none":
        return blocks
    if strategy == "threshold":
        return blocks.where(F.col("sim") > min_sim)
    raise ValueError(f"unknown strategy {strategy!r}")


def relevance(kept: DataFrame, members: DataFrame) -> DataFrame:
    """``column_id, eq_id, block_no, rel``: the share of a block's terms inside the column, where there are any."""
    size = kept.groupBy("eq_id", "block_no").agg(F.sum("nbr_terms").alias("w"))
    inside = members.select("column_id", "eq_id").join(kept.select("eq_id", "block_no", "nbr_id", "nbr_terms"), "eq_id")
    inside = inside.join(members.select("column_id", F.col("eq_id").alias("nbr_id")), ["column_id", "nbr_id"])
    counted = inside.groupBy("column_id", "eq_id", "block_no").agg(F.sum("nbr_terms").alias("hit"))
    return counted.join(size, ["eq_id", "block_no"]).select("column_id", "eq_id", "block_no", F.round(F.col("hit") / F.col("w"), 12).alias("rel"))


def robust_local(kept: DataFrame, members: DataFrame) -> DataFrame:
    """``column_id, eq_id, nbr_id``: of the kept blocks those before the steepest fall in relevance to the column."""
    rated = steepest_drop(relevance(kept, members), ["column_id", "eq_id"], [F.desc("rel"), F.col("block_no")], "rel")
    chosen = rated.where("pos <= stop").select("column_id", "eq_id", "block_no")
    return chosen.join(kept.select("eq_id", "block_no", "nbr_id"), ["eq_id", "block_no"]).select("column_id", "eq_id", "nbr_id")


class RobustSignatures:
    """The robust signatures of every class with respect to every column, for one strategy."""

    def __init__(self, blocks: DataFrame, strategy: str = "column_local", min_sim: float = 0.5, leading_noise: str = "keep_first"):
        self.strategy = strategy
        base = "before_noise" if strategy == "column_local" else strategy
        self.kept = robust(blocks, base, min_sim, leading_noise)

    def of(self, members: DataFrame) -> DataFrame:
        """``column_id, eq_id, nbr_id`` for the classes in ``members``."""
        if self.strategy == "column_local":
            return robust_local(self.kept, members)
        return members.select("column_id", "eq_id").join(self.kept.select("eq_id", "nbr_id"), "eq_id").select("column_id", "eq_id", "nbr_id")
