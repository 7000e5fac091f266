"""Local domains inside columns, and strong domains that many columns agree on."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.operators.components import components, components_by_group
from coldom.operators.expansion import SCALE, exact
from coldom.operators.pruning import RobustSignatures
from coldom.operators.similarity import shared
from coldom.plans.durable import durable

GROUP_EDGES = 50_000  # edges of a column that one task may hold


def edges(expanded: DataFrame, named: DataFrame) -> DataFrame:
    """``column_id, src, dst``: two classes of a column of which one names the other."""
    inside = expanded.select("column_id", F.col("eq_id").alias("nbr_id"))
    both = named.where("eq_id <> nbr_id").join(inside, ["column_id", "nbr_id"])
    return both.select("column_id", F.least("eq_id", "nbr_id").alias("src"), F.greatest("eq_id", "nbr_id").alias("dst")).distinct()


def labelled(links: DataFrame, method: str, limit: int = GROUP_EDGES) -> DataFrame:
    """``column_id, node, component``: a column of up to ``limit`` edges in one batch, larger ones by rounds over all of them at once."""
    if method == "contraction":
        return components(links, "src", "dst", keys=["column_id"])
    if method != "grouped":
        raise ValueError(f"unknown method {method!r}")
    links = durable(links)
    large = durable(links.groupBy("column_id").agg(F.count("*").alias("n")).where(F.col("n") > limit).select("column_id"))
    if large.isEmpty():
        return components_by_group(links, "src", "dst", ["column_id"])
    small = components_by_group(links.join(large, "column_id", "left_anti"), "src", "dst", ["column_id"])
    return small.unionByName(components(links.join(large, "column_id", "left_semi"), "src", "dst", keys=["column_id"]))


def local_domains(expanded: DataFrame, signatures: RobustSignatures, method: str = "grouped") -> DataFrame:
    """``column_id, local_id, eq_id, n_terms, is_original`` of clusters with at least two terms and one original term.

    ``grouped`` labels a column in one batch unless it has too many edges for that, ``contraction`` goes by rounds over all columns at once.
    """
    named = signatures.of(expanded)
    links = edges(expanded, named)
    labels = labelled(links, method).select("column_id", F.col("node").alias("eq_id"), F.col("component").alias("local_id"))
    alone = named.where("eq_id = nbr_id").select("column_id", "eq_id", F.col("eq_id").alias("own"))
    joined = expanded.join(labels, ["column_id", "eq_id"], "left").join(alone, ["column_id", "eq_id"], "left")
    placed = joined.withColumn("local_id", F.coalesce("local_id", "own")).where("local_id is not null")
    genuine = placed.groupBy("column_id", "local_id").agg(F.bool_or("is_original").alias("genuine")).where("genuine").select("column_id", "local_id")
    return placed.join(genuine, ["column_id", "local_id"]).select("column_id", "local_id", "eq_id", "n_terms", "is_original")


def contents(local: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(``domain_id, eq_id, n_terms`` of distinct local domains, ``domain_id, column_id`` of the columns that hold them)."""
    mark = local.groupBy("column_id", "local_id").agg(
        F.count("*").alias("k"), F.sum(F.xxhash64("eq_id").cast("decimal(38,0)")).alias("total"), F.bit_xor(F.xxhash64(F.lit("mix"), "eq_id")).alias("mix")
    ).select("column_id", "local_id", F.xxhash64("k", "total", "mix").alias("domain_id"))
    first = mark.groupBy("domain_id").agg(F.min(F.struct("column_id", "local_id")).alias("f")).select("domain_id", "f.column_id", "f.local_id")
    members = local.join(first, ["column_id", "local_id"]).select("domain_id", "eq_id", "n_terms")
    return members, mark.select("domain_id", "column_id").distinct()


def similar(members: DataFrame, min_sim: float = 0.0) -> DataFrame:
    """``domain_id, other_id, inter, uni`` of domains that share terms; a domain meets itself too."""
    size = members.groupBy("domain_id").agg(F.sum("n_terms").alias("w"))
    met = shared(members, "eq_id", "domain_id", "n_terms")  # a class that many domains hold is cut into buckets
    one = met.select(F.col("a").alias("domain_id"), F.col("b").alias("other_id"), "inter")
    inter = one.unionByName(one.select(F.col("other_id").alias("domain_id"), F.col("domain_id").alias("other_id"), "inter")).unionByName(size.select("domain_id", F.col("domain_id").alias("other_id"), F.col("w").alias("inter")))
    both = inter.join(size, "domain_id").join(size.select(F.col("domain_id").alias("other_id"), F.col("w").alias("v")), "other_id")
    out = both.select("domain_id", "other_id", "inter", (F.col("w") + F.col("v") - F.col("inter")).alias("uni"))
    return out.where(SCALE * F.col("inter") > exact(min_sim) * F.col("uni"))


def supports(members: DataFrame, owners: DataFrame, column_weights: DataFrame | None, taus: dict[str, float]) -> DataFrame:
    """``domain_id`` and, for each named threshold, the number of other columns with a similar local domain."""
    near = similar(members, min(taus.values()))
    held = owners.select(F.col("domain_id").alias("other_id"), "column_id")
    best = near.join(held, "other_id").groupBy("domain_id", "column_id").agg(*[F.bool_or(SCALE * F.col("inter") > exact(t) * F.col("uni")).alias(k) for k, t in taus.items()])
    if column_weights is not None:
        best = best.join(column_weights, "column_id")
    weight = F.col("weight") if column_weights is not None else F.lit(1).cast("bigint")
    return best.groupBy("domain_id").agg(*[(F.sum(F.when(F.col(k), weight).otherwise(F.lit(0).cast("bigint"))) - 1).alias(k) for k in taus])


def strong_domains(local: DataFrame, column_weights: DataFrame | None = None, sim_strong: float = 0.5, sim_type: float = 0.1, share_strong: float = 0.25) -> tuple[DataFrame, DataFrame]:
    """(``domain_id, sup_strong, sup_type, n_cols`` of strong domains, ``domain_id, eq_id, n_terms`` of all distinct local domains).

    A domain seen in one column only has no type frequency and is never strong.
    """
    if sim_strong <= sim_type:
        raise ValueError("sim_strong must exceed sim_type")
    members, owners = contents(local)
    found = supports(members, owners, column_weights, {"sup_strong": sim_strong, "sup_type": sim_type})
    held = owners if column_weights is None else owners.join(column_weights, "column_id")
    n = held.groupBy("domain_id").agg((F.count("*") if column_weights is None else F.sum("weight")).alias("n_cols"))
    enough = (F.col("sup_type") > 0) & (SCALE * F.col("sup_strong") > exact(share_strong) * F.col("sup_type"))
    return found.where(enough).join(n, "domain_id").select("domain_id", "sup_strong", "sup_type", "n_cols"), members


def strong_by_count(local: DataFrame, n: int, column_weights: DataFrame | None = None, sim_strong: float = 0.5) -> DataFrame:
    """The fixed rule: at least ``n`` other columns with a similar local domain."""
    members, owners = contents(local)
    return supports(members, owners, column_weights, {"sup_strong": sim_strong}).where(F.col("sup_strong") >= n)


def identical_counts(local: DataFrame, column_weights: DataFrame | None = None) -> DataFrame:
    """The other simple rule: how many columns hold exactly this local domain."""
    _, owners = contents(local)
    held = owners if column_weights is None else owners.join(column_weights, "column_id")
    return held.groupBy("domain_id").agg((F.count("*") if column_weights is None else F.sum("weight")).alias("n_cols"))
