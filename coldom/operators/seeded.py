"""A user's seed terms turned into a domain with the help of local domains.

All functions work on ``domains(domain_id, term)`` and ``seeds(seed_id, term)``;
every seed set of a frame is worked off in the same job.

A row may stand for a whole class of terms: ``term`` is then the class, and a
column ``n`` says how many of its terms the domain or the seed holds. Domains hold
whole classes, so sizes and hits are sums, and no domain is opened to its terms
before the result. Seed terms outside all domains have null for their class.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _n(df: DataFrame) -> Column:
    """How many terms a row stands for."""
    return F.col("n") if "n" in df.columns else F.lit(1).cast("bigint")


def hits(domains: DataFrame, seeds: DataFrame) -> DataFrame:
    """``seed_id, domain_id, hits, size, n_seed`` for domains that hold a seed term."""
    size = domains.groupBy("domain_id").agg(F.sum(_n(domains)).alias("size"))
    n_seed = seeds.groupBy("seed_id").agg(F.sum(_n(seeds)).alias("n_seed"))
    hit = seeds.select("seed_id", "term", _n(seeds).alias("n")).join(domains.select("domain_id", "term"), "term").groupBy("seed_id", "domain_id").agg(F.sum("n").alias("hits"))
    return hit.join(size, "domain_id").join(n_seed, "seed_id")


def ranked(hit: DataFrame, by: str) -> DataFrame:
    """Rank from 1 by ``precision`` or ``f1`` against the seed; ties by hits, then domain."""
    score = {"precision": F.col("hits") / F.col("size"), "f1": 2 * F.col("hits") / (F.col("size") + F.col("n_seed"))}[by]
    order = Window.partitionBy("seed_id").orderBy(F.round(score, 12).desc(), F.desc("hits"), "domain_id")
    return hit.withColumn("rank", F.row_number().over(order))


def first_ranks(domains: DataFrame, ranks: DataFrame) -> DataFrame:
    """``seed_id, term, first, n``: the smallest rank of a domain that holds the term."""
    held = domains.select("domain_id", "term", _n(domains).alias("n"))
    return ranks.select("seed_id", "domain_id", "rank").join(held, "domain_id").groupBy("seed_id", "term").agg(F.min("rank").alias("first"), F.max("n").alias("n"))


def curve(domains: DataFrame, seeds: DataFrame, against: DataFrame | None = None) -> DataFrame:
    """``seed_id, rank, size, hits, n_seed, precision, recall, f1`` of the union of the first ``rank`` domains.

    The union of a prefix holds the terms whose first rank lies in it, so all
    prefixes come from one running sum. ``against`` replaces the seed as the measure.
    """
    measure = seeds if against is None else against
    first = first_ranks(domains, ranked(hits(domains, seeds), "precision"))
    marked = first.join(measure.select("seed_id", "term", _n(measure).alias("hit")), ["seed_id", "term"], "left")
    per = marked.groupBy("seed_id", F.col("first").alias("rank")).agg(F.sum("n").alias("n"), F.sum(F.coalesce("hit", F.lit(0).cast("bigint"))).alias("h"))
    run = Window.partitionBy("seed_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    n_seed = measure.groupBy("seed_id").agg(F.sum(_n(measure)).alias("n_seed"))
    out = per.select("seed_id", "rank", F.sum("n").over(run).alias("size"), F.sum("h").over(run).alias("hits")).join(n_seed, "seed_id")
    return out.withColumns({
        "precision": F.round(F.col("hits") / F.col("size"), 9),
        "recall": F.round(F.col("hits") / F.col("n_seed"), 9),
        "f1": F.round(2 * F.col("hits") / (F.col("size") + F.col("n_seed")), 9),
    })


def _shaped(out: DataFrame, domains: DataFrame) -> DataFrame:
    return out.select("seed_id", "term", *["n"] * ("n" in domains.columns))


def enhance(domains: DataFrame, seeds: DataFrame) -> DataFrame:
    """``seed_id, term`` (and ``n``, if domains have it): the union of the prefix with the best F against the seed, the shortest at a tie."""
    best = curve(domains, seeds).groupBy("seed_id").agg(F.max(F.struct("f1", (-F.col("rank")).alias("neg")))["neg"].alias("neg"))
    first = first_ranks(domains, ranked(hits(domains, seeds), "precision"))
    return _shaped(first.join(best, "seed_id").where(F.col("first") <= -F.col("neg")), domains)


def bootstrap(domains: DataFrame, seeds: DataFrame, include_seed: bool = False) -> DataFrame:
    """A larger seed from a small one: the best domain by F, and each later one that first covers some seed term.

    Domains inside the seed are left out. Those kept are the first ranks of seed
    terms, together with rank 1.
    """
    ranks = ranked(hits(domains, seeds).where(F.col("hits") < F.col("size")), "f1")
    covering = seeds.select("seed_id", "term").join(domains.select("domain_id", "term"), "term").join(ranks.select("seed_id", "domain_id", "rank"), ["seed_id", "domain_id"])
    kept = covering.groupBy("seed_id", "term").agg(F.min("rank").alias("rank")).select("seed_id", "rank")
    kept = kept.unionByName(ranks.where("rank = 1").select("seed_id", "rank")).distinct()
    chosen = ranks.join(kept, ["seed_id", "rank"]).select("seed_id", "domain_id")
    out = chosen.join(domains, "domain_id").select("seed_id", "term", _n(domains).alias("n"))
    if include_seed:
        out = out.unionByName(seeds.select("seed_id", "term", _n(seeds).alias("n")))
    return _shaped(out.groupBy("seed_id", "term").agg(F.max("n").alias("n")), domains)


def enhance_small(domains: DataFrame, seeds: DataFrame) -> DataFrame:
    """:func:`bootstrap`, then :func:`enhance`."""
    return enhance(domains, bootstrap(domains, seeds))
