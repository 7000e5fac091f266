"""Co-occurrence of equivalence classes and similarity of their column sets."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HEAVY = 2000


def estimate(members: DataFrame) -> DataFrame:
    """One row: columns, cells and pair rows before aggregation, the quadratic cost to look at first."""
    per = members.groupBy("column_id").agg(F.count("*").alias("k"))
    return per.agg(F.count("*").alias("n_columns"), F.sum("k").alias("n_cells"), F.sum((F.col("k") * (F.col("k") - 1) / 2).cast("bigint")).alias("n_pairs"), F.max("k").alias("largest"))


def shared(rows: DataFrame, group: str, item: str, weight: str, heavy: int = HEAVY) -> DataFrame:
    """``a, b, inter`` with a < b: for items that meet in groups, the weights of these groups (or of an item's rows in them) added up."""
    return cooccurrence(rows.select(F.col(group).alias("column_id"), F.col(item).alias("eq_id"), F.col(weight).alias("weight")), heavy)


def cooccurrence(members: DataFrame, heavy: int = HEAVY) -> DataFrame:
    """``a, b, inter`` with a < b for classes that share a column.

    A column of k classes is cut into ceil(k / heavy) buckets, and each pair of
    buckets is joined by itself: no task handles more than heavy^2 pairs of a column.
    """
    weight = F.col("weight") if "weight" in members.columns else F.lit(1).cast("bigint")
    sized = members.select("column_id", "eq_id", weight.alias("weight")).join(members.groupBy("column_id").agg(F.ceil(F.count("*") / heavy).cast("int").alias("g")), "column_id")
    own = sized.withColumn("own", F.pmod(F.xxhash64("eq_id"), F.col("g")).cast("int"))
    cell = F.explode(F.transform(F.sequence(F.lit(0), F.col("g") - 1), lambda j: F.struct(F.least("own", j).alias("i"), F.greatest("own", j).alias("j"))))
    dealt = own.select("column_id", "eq_id", "weight", "own", cell.alias("c")).select("column_id", "c.i", "c.j", "eq_id", "weight", "own")
    left = dealt.select("column_id", "i", "j", F.col("eq_id").alias("a"), "weight", F.col("own").alias("ga"))
    right = dealt.select("column_id", "i", "j", F.col("eq_id").alias("b"), F.col("own").alias("gb"))
    met = left.join(right, ["column_id", "i", "j"]).where((F.col("a") < F.col("b")) & ((F.col("i") == F.col("j")) | (F.col("ga") != F.col("gb"))))
    return met.groupBy("a", "b").agg(F.sum("weight").alias("inter"))


#: Similarities of column sets from the shared columns, both sizes and the number of columns.
KINDS: dict[str, Callable[[Column, Column, Column, Column], Column]] = {
    "jaccard": lambda i, na, nb, n: i / (na + nb - i),
    "dice": lambda i, na, nb, n: 2 * i / (na + nb),
    "overlap": lambda i, na, nb, n: i / F.least(na, nb),
    "cosine": lambda i, na, nb, n: i / F.sqrt(na * nb),
    "containment": lambda i, na, nb, n: i / na,
    "npmi": lambda i, na, nb, n: F.when(i == n, F.lit(1.0)).otherwise((F.log(i * n / (na * nb)) / -F.log(i / n) + 1) / 2),
}


def score(pairs: DataFrame, eqs: DataFrame, kind: str | Callable = "jaccard", n_columns: int | None = None) -> DataFrame:
    """``a, b, inter, uni, sim``. ``containment`` is of a in b; both directions come with ``signatures.context``."""
    f = KINDS[kind] if isinstance(kind, str) else kind
    size = eqs.select("eq_id", "n_cols")
    both = pairs.join(size.select(F.col("eq_id").alias("a"), F.col("n_cols").alias("na")), "a").join(size.select(F.col("eq_id").alias("b"), F.col("n_cols").alias("nb")), "b")
    i, na, nb = (F.col(c).cast("double") for c in ("inter", "na", "nb"))
    n = F.lit(float(n_columns)) if n_columns else F.lit(None).cast("double")
    sim = F.round(f(i, na, nb, n), 12)
    out = both.select("a", "b", "inter", (F.col("na") + F.col("nb") - F.col("inter")).alias("uni"), "na", "nb", sim.alias("sim"))
    if kind == "containment":
        out = out.withColumn("sim_back", F.round(f(i, nb, na, n), 12))
    return out
