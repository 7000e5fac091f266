"""Uses of domains: annotating columns, union search, review of seeds, as-of versions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.operators.similarity import shared


def annotate_columns(domains: DataFrame, cells: DataFrame, min_share: float = 0.5) -> DataFrame:
    """``column_id, domain_id, hits, n_terms``: domains that hold over ``min_share`` of a column's terms."""
    size = cells.groupBy("column_id").agg(F.count("*").alias("n_terms"))
    met = cells.join(domains, "term").groupBy("column_id", "domain_id").agg(F.count("*").alias("hits"))
    return met.join(size, "column_id").where(F.col("hits") > min_share * F.col("n_terms"))


def unionable(annotations: DataFrame, owners: DataFrame | None = None) -> DataFrame:
    """``a, b, n_domains`` of columns annotated with the same domain.

    With ``owners(column_id, owner)`` columns of equal content stand as their owner, so pairs are
    between representatives and the owners' table tells who else belongs to them.
    """
    own = annotations if owners is None else annotations.join(owners.where("column_id = owner").select("column_id"), "column_id", "left_semi")
    return shared(own.withColumn("one", F.lit(1).cast("bigint")), "domain_id", "column_id", "one").withColumnRenamed("inter", "n_domains")


def summary(annotations: DataFrame, domains: DataFrame, k: int = 5) -> DataFrame:
    """``domain_id, n_columns, n_terms, examples``: the collection at a glance."""
    size = domains.groupBy("domain_id").agg(F.count("*").alias("n_terms"), F.slice(F.array_sort(F.collect_set("term")), 1, k).alias("examples"))
    return annotations.groupBy("domain_id").agg(F.count_distinct("column_id").alias("n_columns")).join(size, "domain_id")


def review(cells: DataFrame, seed: DataFrame, min_overlap: float = 0.5) -> DataFrame:
    """``column_id, n_seed, n_terms, others``: columns with over ``min_overlap`` of their terms in the seed, and what else they hold."""
    marked = cells.join(seed.select("term", F.lit(1).alias("hit")), "term", "left")
    per = marked.groupBy("column_id").agg(F.count("hit").alias("n_seed"), F.count("*").alias("n_terms"), F.array_sort(F.collect_list(F.when(F.col("hit").isNull(), F.col("term")))).alias("others"))
    return per.where(F.col("n_seed") > min_overlap * F.col("n_terms"))


def as_of(rows: DataFrame, versions: DataFrame, key: str, ts: str, valid_from: str) -> DataFrame:
    """``rows`` with the latest version of their key at their time; rows without one are kept.

    Both sides go through one shuffle on the key and a running last value: no row meets all versions.
    """
    from pyspark.sql import Window

    value = [c for c in versions.columns if c not in (key, valid_from)]
    left = rows.withColumn("_t", F.col(ts)).withColumn("_row", F.lit(1))
    right = versions.select(key, F.col(valid_from).alias("_t"), F.struct(*value, valid_from).alias("_version"), F.lit(0).alias("_row"))
    order = Window.partitionBy(key).orderBy("_t", "_row").rowsBetween(Window.unboundedPreceding, 0)
    both = left.unionByName(right, allowMissingColumns=True).withColumn("_version", F.last("_version", ignorenulls=True).over(order))
    return both.where("_row = 1").select(*rows.columns, *[F.col(f"_version.{c}").alias(c) for c in [*value, valid_from]])
