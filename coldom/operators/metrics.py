"""Accuracy and cost measures. Domains are ``(domain_id, term)``, true domains ``(gtd, term)``."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def f1(hits: Column, size: Column, size_true: Column) -> Column:
    return F.round(2 * hits / (size + size_true), 9)


def scores(domains: DataFrame, gtds: DataFrame) -> DataFrame:
    """``gtd, domain_id, hits, n_domain, n_gtd, precision, recall, f1`` for every pair that shares a term."""
    n_domain = domains.groupBy("domain_id").agg(F.count("*").alias("n_domain"))
    n_gtd = gtds.groupBy("gtd").agg(F.count("*").alias("n_gtd"))
    met = gtds.join(domains, "term").groupBy("gtd", "domain_id").agg(F.count("*").alias("hits"))
    out = met.join(n_domain, "domain_id").join(n_gtd, "gtd")
    return out.select("gtd", "domain_id", "hits", "n_domain", "n_gtd", F.round(F.col("hits") / F.col("n_domain"), 9).alias("precision"), F.round(F.col("hits") / F.col("n_gtd"), 9).alias("recall"), f1(F.col("hits"), F.col("n_domain"), F.col("n_gtd")).alias("f1"))


def best_cluster(domains: DataFrame, gtds: DataFrame) -> DataFrame:
    """``gtd, n_gtd, best_f``: the best F of a single cluster; 0 where none meets the domain."""
    best = scores(domains, gtds).groupBy("gtd").agg(F.max("f1").alias("best"))
    return gtds.groupBy("gtd").agg(F.count("*").alias("n_gtd")).join(best, "gtd", "left").select("gtd", "n_gtd", F.coalesce("best", F.lit(0.0)).alias("best_f"))


def n_clusters(domains: DataFrame) -> DataFrame:
    return domains.agg(F.count_distinct("domain_id").alias("n_clusters"))


def mean_goal_f(found: DataFrame, seeds: DataFrame, gtds: DataFrame) -> DataFrame:
    """``gtd, amount, mean_f``: F of what a seed became against its whole domain, over all trials; a seed that became nothing counts 0.

    All frames are by class: ``term`` is the class and ``n`` says how many of its terms are meant. Part of a class is part of a seed, which lies in its domain.
    """
    who = seeds.select("seed_id", "gtd", "amount").distinct()
    n = gtds.groupBy("gtd").agg(F.sum("n").alias("n_gtd"))
    marked = found.join(who, "seed_id").join(gtds.select("gtd", "term", F.col("n").alias("goal")), ["gtd", "term"], "left")
    counts = marked.groupBy("seed_id").agg(F.sum("n").alias("size"), F.sum(F.when(F.col("goal").isNotNull(), F.least("n", "goal"))).alias("hits"))
    each = who.join(counts, "seed_id", "left").join(n, "gtd").fillna(0, ["size", "hits"])
    return each.groupBy("gtd", "amount").agg(F.round(F.avg(f1(F.col("hits"), F.col("size"), F.col("n_gtd"))), 6).alias("mean_f"))


def mean_f(best: DataFrame, by: list[str], value: str = "best_f") -> DataFrame:
    """Means at every level of ``by`` from all to none."""
    return best.rollup(*by).agg(F.round(F.avg(value), 9).alias("mean_f"), F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("level"))


def compare(best_a: DataFrame, best_b: DataFrame) -> DataFrame:
    """One row: in how many domains the first system wins, ties and loses."""
    both = best_a.select("gtd", F.col("best_f").alias("fa")).join(best_b.select("gtd", F.col("best_f").alias("fb")), "gtd", "full").fillna(0.0)
    return both.agg(F.count_if(F.col("fa") > F.col("fb")).alias("wins"), F.count_if(F.col("fa") == F.col("fb")).alias("ties"), F.count_if(F.col("fa") < F.col("fb")).alias("losses"))


def corpus_stats(cells: DataFrame, n_classes: DataFrame, approximate: bool = False) -> DataFrame:
    """One row: columns, terms, cells and classes; ``approximate`` counts with sketches."""
    distinct = F.approx_count_distinct if approximate else F.count_distinct
    return cells.agg(distinct("column_id").alias("n_columns"), distinct("term").alias("n_terms"), F.count("*").alias("n_cells")).crossJoin(n_classes.agg(F.count("*").alias("n_eqs")))


def eq_reduction(eqs: DataFrame) -> DataFrame:
    """``n_terms, n_eqs``: how many classes have how many terms."""
    return eqs.groupBy("n_terms").agg(F.count("*").alias("n_eqs"))


def coverage(cells: DataFrame, dictionary: DataFrame) -> DataFrame:
    """One row: terms, terms in the dictionary and their share."""
    terms = cells.select("term").distinct()
    known = terms.join(dictionary.select("term", F.lit(1).alias("known")), "term", "left")
    return known.agg(F.count("*").alias("n_terms"), F.count("known").alias("n_known"), F.round(F.count("known") / F.count("*"), 9).alias("share"))


def pairwise_range(scored: DataFrame, eqs: DataFrame, eq_terms: DataFrame, gtds: DataFrame) -> DataFrame:
    """``gtd, n_pairs, low, high``: similarities of pairs of classes inside a true domain."""
    inside = eq_terms.join(gtds, "term").select("gtd", "eq_id").distinct()
    pairs = scored.join(inside.select("gtd", F.col("eq_id").alias("a")), "a").join(inside.select("gtd", F.col("eq_id").alias("b")), ["gtd", "b"])
    return pairs.groupBy("gtd").agg(F.count("*").alias("n_pairs"), F.round(F.min("sim"), 9).alias("low"), F.round(F.max("sim"), 9).alias("high"))


def domain_columns(cells: DataFrame, gtds: DataFrame) -> DataFrame:
    """``gtd, n_columns, n_majority``: columns with a term of the domain, and with most of its terms."""
    size = gtds.groupBy("gtd").agg(F.count("*").alias("n"))
    met = cells.join(gtds, "term").groupBy("gtd", "column_id").agg(F.count("*").alias("hits")).join(size, "gtd")
    return met.groupBy("gtd").agg(F.count("*").alias("n_columns"), F.count_if(2 * F.col("hits") > F.col("n")).alias("n_majority"))


def signature_noise(signatures: DataFrame, eq_terms: DataFrame, gtds: DataFrame) -> DataFrame:
    """``gtd, n_pairs, noise``: share of neighbour terms, over the domain's terms, that share no true domain with them."""
    known = eq_terms.join(gtds, "term").select("gtd", "eq_id").distinct()
    pairs = signatures.join(known, "eq_id").select("gtd", "eq_id", "nbr_id", "nbr_terms")
    own = known.select("eq_id", F.col("gtd").alias("g")).join(known.select(F.col("eq_id").alias("nbr_id"), F.col("gtd").alias("g")), "g").select("eq_id", "nbr_id").distinct()
    marked = pairs.join(own.withColumn("fine", F.lit(1)), ["eq_id", "nbr_id"], "left")
    noisy = F.sum(F.when(F.col("fine").isNull(), F.col("nbr_terms")).otherwise(0))
    return marked.groupBy("gtd").agg(F.sum("nbr_terms").alias("n_pairs"), F.round(noisy / F.sum("nbr_terms"), 9).alias("noise"))


def expansion_gain(expanded: DataFrame) -> DataFrame:
    """``round_added, n_columns, n_terms``: what each round brought."""
    return expanded.groupBy("round_added").agg(F.count_distinct("column_id").alias("n_columns"), F.sum("n_terms").alias("n_terms"))


def domain_counts(members: DataFrame, strong: DataFrame) -> DataFrame:
    """One row: distinct local domains and strong domains."""
    return members.agg(F.count_distinct("domain_id").alias("n_local")).crossJoin(strong.agg(F.count("*").alias("n_strong")))
