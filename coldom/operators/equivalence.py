"""Equivalence classes: terms with the same set of columns."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.plans.durable import durable


PARTS = 256  # representatives of a class that ``parts`` keeps apart


@dataclass(frozen=True)
class Classes:
    """``eq_terms(eq_id, rep, term)``, ``eqs(eq_id, rep, n_terms, n_cols)``, ``eq_columns(column_id, eq_id, n_terms)``."""

    eq_terms: DataFrame
    eqs: DataFrame
    eq_columns: DataFrame


def term_columns(cells: DataFrame) -> DataFrame:
    """``term, columns``: the sorted column set of each term."""
    return cells.groupBy("term").agg(F.array_sort(F.collect_set("column_id")).alias("columns"))


def _fingerprints(cells: DataFrame, *salt: str) -> DataFrame:
    """``term, n_cols, total, mix``: adds up on the map side; no term ever carries its columns."""
    named = [*map(F.lit, salt), F.col("column_id")]
    return cells.groupBy("term").agg(
        F.count("*").alias("n_cols"), F.sum(F.xxhash64(*named).cast("decimal(38,0)")).alias("total"), F.bit_xor(F.xxhash64(F.lit("mix"), *named)).alias("mix")
    )


def _marks(cells: DataFrame, method: str) -> tuple[DataFrame, list[str]]:
    if method == "array":
        return term_columns(cells).select("term", "columns", F.size("columns").cast("bigint").alias("n_cols")), ["columns", "n_cols"]
    if method == "fingerprint":
        return _fingerprints(cells), ["n_cols", "total", "mix"]
    if method == "parts":
        alike = ["n_cols", "total", "mix"]
        marks = durable(_fingerprints(cells, "parts"))
        alone = F.when(F.col("n") <= PARTS, F.col("term")).otherwise(F.pmod(F.xxhash64("term"), F.lit(PARTS)).cast("string"))
        return marks.join(marks.groupBy(*alike).agg(F.count("*").alias("n")), alike).withColumn("own", alone).drop("n"), [*alike, "own"]
    if method == "identity":
        return cells.groupBy("term").agg(F.count("*").alias("n_cols")).select("term", F.col("term").alias("own"), "n_cols"), ["own", "n_cols"]
    raise ValueError(f"unknown method {method!r}")


def classes(cells: DataFrame, method: str = "fingerprint", verify: bool = False) -> Classes:
    """Classes of distinct cells; ``identity`` keeps every term alone. ``verify`` compares column sets term by term.

    ``parts`` keeps every term alone too, but of terms with the same columns ``PARTS`` representatives at most, which the
    others are members of: pairs grow with the number of column sets, not with the square of the terms, and no term is left out.
    """
    marks, keys = _marks(cells, method)
    grouped = marks.groupBy(*keys).agg(F.min("term").alias("rep"), F.count("*").alias("n_terms"))
    eqs = grouped.select(F.xxhash64("rep").alias("eq_id"), "rep", "n_terms", "n_cols", *[k for k in keys if k != "n_cols"])
    eq_terms = marks.join(eqs.drop("n_terms"), keys).select("eq_id", "rep", "term")
    eqs = eqs.select("eq_id", "rep", "n_terms", "n_cols")
    eq_columns = cells.join(eqs, cells["term"] == eqs["rep"]).select("column_id", "eq_id", "n_terms")
    if verify:
        exact = term_columns(cells)
        wrong = eq_terms.join(exact, "term").join(exact.select(F.col("term").alias("rep"), F.col("columns").alias("rep_columns")), "rep").where("columns <> rep_columns")
        if not wrong.isEmpty():
            raise ValueError("two column sets share a fingerprint")
    return Classes(eq_terms, eqs, eq_columns)


def compress_columns(eq_columns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Columns of equal content as one: (``column_id, owner`` with the smallest owner, members of owners with their weight)."""
    mark = eq_columns.groupBy("column_id").agg(
        F.count("*").alias("k"), F.sum(F.xxhash64("eq_id").cast("decimal(38,0)")).alias("total"), F.bit_xor(F.xxhash64(F.lit("mix"), "eq_id")).alias("mix")
    )
    owners = mark.groupBy("k", "total", "mix").agg(F.min("column_id").alias("owner"), F.count("*").alias("weight"))
    owned = mark.join(owners, ["k", "total", "mix"]).select("column_id", "owner", "weight")
    members = eq_columns.join(owned.where("column_id = owner").select("column_id", "weight"), "column_id")
    return owned.select("column_id", "owner"), members.select("column_id", "eq_id", "n_terms", "weight")
