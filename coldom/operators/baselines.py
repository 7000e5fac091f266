"""The methods that the engine is compared with."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coldom.operators.components import components
from coldom.operators.expansion import SCALE, exact
from coldom.operators.similarity import shared
from coldom.plans.durable import durable

LEVELS = tuple(round(1 - k / 10, 1) for k in range(11))


def sweep_candidates(scored: DataFrame, eqs: DataFrame, levels: Sequence[float] = LEVELS) -> DataFrame:
    """``cand_id, theta, height, eq_id, n_terms``: components of the similarity graph as the threshold falls.

    An edge counts at a level if its similarity exceeds it, at level 0 always. A
    level sees only edges between the components of the level before. Components
    of one term are no candidates; ``height`` counts merges.
    """
    nodes = durable(eqs.select("eq_id", "n_terms", F.col("eq_id").alias("label"), F.lit(0).alias("height")))
    out = None
    own = nodes.where("n_terms > 1").select(F.col("label").alias("cand_id"), F.lit(1.0).alias("theta"), F.lit(0).alias("height"), "eq_id", "n_terms")
    above = None
    for theta in levels:
        cut = F.col("sim") > theta if theta > 0 else F.col("sim") > 0
        fresh = scored.where(cut if above is None else cut & ~(F.col("sim") > above))
        above = theta
        label = nodes.select("eq_id", "label")
        links = fresh.join(label.withColumnsRenamed({"eq_id": "a", "label": "src"}), "a").join(label.withColumnsRenamed({"eq_id": "b", "label": "dst"}), "b")
        merged = components(links.select("src", "dst").where("src <> dst").distinct())
        if merged.isEmpty():
            continue
        step = merged.select(F.col("node").alias("label"), F.col("component").alias("new"))
        height = nodes.join(step, "label").groupBy("new").agg((F.max("height") + 1).alias("new_height"))
        moved = nodes.join(step, "label", "left").join(height, "new", "left")
        nodes = durable(moved.select("eq_id", "n_terms", F.coalesce("new", "label").alias("label"), F.coalesce("new_height", "height").alias("height"), F.col("new").isNotNull().alias("changed")))
        part = nodes.where("changed").select(F.xxhash64("label", F.lit(theta)).alias("cand_id"), F.lit(float(theta)).alias("theta"), "height", "eq_id", "n_terms")
        out = part if out is None else out.unionByName(part)
    return own if out is None else own.unionByName(out)


def best_column(candidates: DataFrame, eq_columns: DataFrame) -> DataFrame:
    """``cand_id, inter, uni``: the column that a candidate resembles most, both sizes in terms."""
    size = candidates.groupBy("cand_id").agg(F.sum("n_terms").alias("w"))
    width = eq_columns.groupBy("column_id").agg(F.sum("n_terms").alias("v"))
    met = candidates.select("cand_id", "eq_id", "n_terms").join(eq_columns.select("column_id", "eq_id"), "eq_id").groupBy("cand_id", "column_id").agg(F.sum("n_terms").alias("inter"))
    both = met.join(size, "cand_id").join(width, "column_id").withColumn("uni", F.col("w") + F.col("v") - F.col("inter"))
    top = both.groupBy("cand_id").agg(F.max(F.struct((F.col("inter") / F.col("uni")).alias("jaccard"), "inter", "uni")).alias("m"))
    return top.select("cand_id", "m.inter", "m.uni")


def sweep_select(candidates: DataFrame, eq_columns: DataFrame, min_jaccard: float = 0.0, max_height: int | None = None) -> DataFrame:
    """Candidates whose best column reaches ``min_jaccard``, up to ``max_height`` merges."""
    kept = candidates if max_height is None else candidates.where(F.col("height") <= max_height)
    if min_jaccard > 0:
        fine = best_column(kept, eq_columns).where(SCALE * F.col("inter") >= exact(min_jaccard) * F.col("uni"))
        kept = kept.join(fine, "cand_id", "left_semi")
    return kept


def sweep_tune(candidates: DataFrame, eq_columns: DataFrame, eq_terms: DataFrame, gtds: DataFrame, thetas: Sequence[float] = tuple(k / 10 for k in range(1, 10)), heights: Sequence[int] = (1, 3, 5, 7)) -> DataFrame:
    """``min_jaccard, max_height, mean_f, n_clusters`` of all settings in one job; the best comes first."""
    from coldom.operators.metrics import scores

    spark = candidates.sparkSession
    terms = candidates.join(eq_terms, "eq_id").select(F.col("cand_id").alias("domain_id"), "term")
    scored = scores(terms, gtds).select(F.col("domain_id").alias("cand_id"), "gtd", "f1")
    facts = candidates.select("cand_id", "height").distinct().join(best_column(candidates, eq_columns), "cand_id")
    grid = spark.createDataFrame([(float(t), int(h)) for t in thetas for h in heights], "min_jaccard double, max_height int")
    fits = (F.round(F.col("inter") / F.col("uni"), 12) >= F.col("min_jaccard")) & (F.col("height") <= F.col("max_height"))
    chosen = facts.join(F.broadcast(grid), fits).select("min_jaccard", "max_height", "cand_id")
    n_gtd = gtds.select("gtd").distinct().count()
    best = chosen.join(scored, "cand_id").groupBy("min_jaccard", "max_height", "gtd").agg(F.max("f1").alias("f1"))
    mean = best.groupBy("min_jaccard", "max_height").agg(F.round(F.sum("f1") / n_gtd, 9).alias("mean_f"))
    count = chosen.groupBy("min_jaccard", "max_height").agg(F.count("*").alias("n_clusters"))
    out = grid.join(mean, ["min_jaccard", "max_height"], "left").join(count, ["min_jaccard", "max_height"], "left").fillna(0)
    return out.orderBy(F.desc("mean_f"), "n_clusters", "min_jaccard", "max_height")


def class_pairs(scored: DataFrame, eqs: DataFrame) -> DataFrame:
    """``x, y, sim`` in both directions, and 1 for a class and itself."""
    one = scored.select(F.col("a").alias("x"), F.col("b").alias("y"), "sim")
    return one.unionByName(one.select(F.col("y").alias("x"), F.col("x").alias("y"), "sim")).unionByName(eqs.select(F.col("eq_id").alias("x"), F.col("eq_id").alias("y"), F.lit(1.0).alias("sim")))


def seed_growth(scored: DataFrame, eqs: DataFrame, eq_terms: DataFrame, seeds: DataFrame, alpha: float = 0.5, max_iter: int = 20) -> DataFrame:
    """``seed_id, term``: set expansion with a cut-off at the largest between-class variance.

    The score of a term mixes its mean similarity to the seed and to the current
    set; the top part and the seed are the next set, until nothing changes. Terms
    of a class have the same score, so everything runs on classes with their
    sizes and only the result is opened to terms.
    """
    own = seeds.select("seed_id", "term").join(eq_terms.select(F.col("eq_id").alias("y"), "term"), "term").groupBy("seed_id", "y").agg(F.count("*").alias("n"))
    sets = grown_classes(scored, eqs, own, alpha, max_iter)
    size = eqs.select(F.col("eq_id").alias("y"), "n_terms")
    whole = sets.join(size, "y").where("n = n_terms").select("seed_id", F.col("y").alias("eq_id")).join(eq_terms.select("eq_id", "term"), "eq_id").select("seed_id", "term")
    known = seeds.select("seed_id", "term").join(eq_terms.select("term"), "term", "left_semi")
    return whole.unionByName(known).distinct()


def grown_classes(scored: DataFrame, eqs: DataFrame, own: DataFrame, alpha: float = 0.5, max_iter: int = 20) -> DataFrame:
    """``seed_id, y, n`` of :func:`seed_growth` by class: all terms of a class, or as many as the seed (``own``, of the same form) holds."""
    pairs = durable(class_pairs(scored, eqs))
    size = eqs.select(F.col("eq_id").alias("y"), "n_terms")
    own = durable(own)
    sets, base = own, durable(_means(pairs, own))
    for _ in range(max_iter):
        to_set = _means(pairs, sets).withColumnRenamed("mean", "to_set")
        score = F.round(alpha * F.coalesce("mean", F.lit(0.0)) + (1 - alpha) * F.coalesce("to_set", F.lit(0.0)), 9)
        graded = base.join(to_set, ["seed_id", "y"], "full").select("seed_id", "y", score.alias("g")).join(size, "y")
        upper = _upper_class(graded).withColumnRenamed("n_terms", "n")
        new = durable(upper.unionByName(own).groupBy("seed_id", "y").agg(F.max("n").alias("n")))
        same = sets.intersect(new).count() == new.count() == sets.count()
        sets = new
        if same:
            break
    return sets


def _means(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """``seed_id, y, mean``: mean similarity of a class to the terms of a set."""
    size = sets.groupBy("seed_id").agg(F.sum("n").alias("size"))
    total = sets.select("seed_id", F.col("y").alias("x"), "n").join(pairs, "x").groupBy("seed_id", "y").agg(F.sum(F.col("n") * F.col("sim")).alias("s"))
    return total.join(size, "seed_id").select("seed_id", "y", (F.col("s") / F.col("size")).alias("mean"))


def _upper_class(graded: DataFrame) -> DataFrame:
    """Classes above the cut between scores that separates two parts of the terms best."""
    down = Window.partitionBy("seed_id").orderBy(F.desc("g"))
    per = graded.groupBy("seed_id", "g").agg(F.sum("n_terms").alias("c"))
    run = down.rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy("seed_id")
    acc = per.select("seed_id", "g", F.sum("c").over(run).alias("n1"), F.sum(F.col("g") * F.col("c")).over(run).alias("s1"), F.sum("c").over(whole).alias("n"), F.sum(F.col("g") * F.col("c")).over(whole).alias("s"))
    gap = F.col("s1") / F.col("n1") - (F.col("s") - F.col("s1")) / F.nullif(F.col("n") - F.col("n1"), F.lit(0))
    between = F.coalesce(F.round(F.col("n1") * (F.col("n") - F.col("n1")) * gap * gap, 6), F.lit(-1.0))
    cut = acc.groupBy("seed_id").agg(F.max(F.struct(between.alias("v"), F.col("g").alias("g")))["g"].alias("cut"))
    return graded.join(cut, "seed_id").where("g >= cut").select("seed_id", "y", "n_terms")


def overlapping_columns(eq_columns: DataFrame, min_jaccard: float = 0.5) -> DataFrame:
    """``a, b, inter, uni`` of columns with enough common values: the test that disjoint slices fail.

    Counts come from classes with their sizes; a class of very many columns is cut into buckets.
    """
    size = eq_columns.groupBy("column_id").agg(F.sum("n_terms").alias("n"))
    met = shared(eq_columns, "eq_id", "column_id", "n_terms")
    both = met.join(size.select(F.col("column_id").alias("a"), F.col("n").alias("na")), "a").join(size.select(F.col("column_id").alias("b"), F.col("n").alias("nb")), "b")
    out = both.select("a", "b", "inter", (F.col("na") + F.col("nb") - F.col("inter")).alias("uni"))
    return out.where(SCALE * F.col("inter") >= exact(min_jaccard) * F.col("uni"))


def overlaps_with_copies(members: DataFrame, owners: DataFrame, min_jaccard: float = 0.5) -> DataFrame:
    """:func:`overlapping_columns` of the columns that stand for all of equal content, and each other column with the one that stands for it.

    No link is lost: a column has the links of its owner, and every column of the same content is one.
    """
    size = members.groupBy("column_id").agg(F.sum("n_terms").alias("inter"))
    copies = owners.where("column_id <> owner").select(F.col("owner").alias("a"), F.col("column_id").alias("b"))
    same = copies.join(size.withColumnRenamed("column_id", "a"), "a").select("a", "b", "inter", F.col("inter").alias("uni"))
    return overlapping_columns(members, min_jaccard).unionByName(same)


def by_name(columns_meta: DataFrame, attribute: str = "family") -> DataFrame:
    """``attribute, n_columns``: columns grouped by their name."""
    return columns_meta.groupBy(F.lower(F.trim(attribute)).alias("attribute")).agg(F.count("*").alias("n_columns"))
