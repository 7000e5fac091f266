"""Inputs of the experiments: seeds, sparse and noisy corpora, nested samples."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from coldom.plans.durable import durable


def _order(*parts: Column | str) -> Column:
    return F.md5(F.concat_ws(":", *parts))


def sample_seeds(gtds: DataFrame, percents: Sequence[int] = (), sizes: Sequence[int] = (), trials: int = 5) -> DataFrame:
    """``gtd, amount, trial, seed_id, term``: the terms with the smallest digests, other ones in each trial.

    An amount is a share in hundredths (``20%``) or a number of terms; all amounts and trials come from one ranking.
    """
    tried = gtds.withColumn("trial", F.explode(F.sequence(F.lit(1), F.lit(trials))))
    size = Window.partitionBy("gtd", "trial")
    rank = F.row_number().over(size.orderBy(_order("term", F.col("trial").cast("string")), "term"))
    ranked = tried.withColumn("rank", rank).withColumn("n", F.count("*").over(size))
    wanted = [F.struct(F.lit(f"{p}%").alias("amount"), F.greatest(F.lit(1), F.floor((F.col("n") * p + 50) / 100)).cast("bigint").alias("wanted")) for p in percents]
    wanted += [F.struct(F.lit(str(k)).alias("amount"), F.lit(k).cast("bigint").alias("wanted")) for k in sizes]
    out = ranked.withColumn("a", F.explode(F.filter(F.array(*wanted), lambda a: F.col("rank") <= a["wanted"])))
    return out.select("gtd", "a.amount", "trial", F.concat_ws("/", "gtd", "a.amount", F.col("trial").cast("string")).alias("seed_id"), "term")


def in_classes(terms: DataFrame, eq_terms: DataFrame, by: Sequence[str]) -> DataFrame:
    """``(*by), term, n``: how many of the terms lie in which class; null for those in none."""
    placed = terms.join(eq_terms.select("eq_id", "term"), "term", "left")
    return placed.groupBy(*by, F.col("eq_id").alias("term")).agg(F.count("*").alias("n"))


def seed_counts(gtds: DataFrame, eq_terms: DataFrame, percents: Sequence[int] = (), sizes: Sequence[int] = (), trials: int = 5) -> DataFrame:
    """The seeds of :func:`sample_seeds` by class: ``gtd, amount, trial, seed_id, term, n`` with the class as ``term``.

    No seed is written term by term and no domain is ranked as a whole. The first
    digits of the digests are counted; the counts say in which bucket each amount
    ends, and only the terms of those buckets are ranked.
    """
    placed = durable(gtds.select("gtd", "term").join(eq_terms.select("eq_id", "term"), "term", "left").repartition("term"))
    trial = F.explode(F.sequence(F.lit(1), F.lit(trials))).alias("trial")
    tried = placed.select("*", trial).withColumn("digest", _order("term", F.col("trial").cast("string"))).withColumn("bucket", F.substring("digest", 1, 3))
    whole = Window.partitionBy("gtd", "trial")
    counted = tried.groupBy("gtd", "trial", "bucket").agg(F.count("*").alias("here"))
    upto = counted.select("*", F.sum("here").over(whole.orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"), F.sum("here").over(whole).alias("size"))
    wanted = [F.struct(F.lit(f"{p}%").alias("amount"), F.greatest(F.lit(1), F.floor((F.col("size") * p + 50) / 100)).cast("bigint").alias("wanted")) for p in percents]
    wanted += [F.struct(F.lit(str(k)).alias("amount"), F.lit(k).cast("bigint").alias("wanted")) for k in sizes]
    asked = upto.withColumn("a", F.explode(F.array(*wanted))).where(F.col("upto") - F.col("here") < F.col("a.wanted"))
    edges = asked.groupBy("gtd", "trial", "a.amount", "a.wanted").agg(F.max(F.struct("bucket", "upto", "here")).alias("m"))
    full = F.col("m.upto") <= F.col("wanted")  # the last bucket that an amount reaches is in it as a whole, or is its edge
    edge = F.struct("amount", "wanted", "m.bucket", full.alias("full"), (F.col("m.upto") - F.col("m.here")).alias("before"))
    edges = durable(edges.groupBy("gtd", "trial").agg(F.collect_list(edge).alias("edges")))  # a row for each domain and trial
    met = tried.join(edges, ["gtd", "trial"])
    inside = F.transform(F.filter("edges", lambda e: (F.col("bucket") < e["bucket"]) | (e["full"] & (F.col("bucket") == e["bucket"]))), lambda e: e["amount"])
    whole_buckets = met.groupBy("gtd", "trial", "eq_id", F.sort_array(inside).alias("amounts")).agg(F.count("*").alias("n"))
    inside = whole_buckets.select("gtd", "trial", "eq_id", "n", F.explode("amounts").alias("amount"))
    cut = met.withColumn("some", F.filter("edges", lambda e: ~e["full"] & (F.col("bucket") == e["bucket"]))).where("size(some) > 0").select("gtd", "trial", "bucket", "digest", "term", "eq_id", "some")
    order = F.row_number().over(Window.partitionBy("gtd", "trial", "bucket").orderBy("digest", "term"))
    last = cut.withColumn("place", order).withColumn("a", F.explode(F.filter("some", lambda e: e["before"] + F.col("place") <= e["wanted"]))).select("gtd", "trial", "eq_id", F.lit(1).cast("bigint").alias("n"), "a.amount")
    out = inside.unionByName(last).groupBy("gtd", "amount", "trial", F.col("eq_id").alias("term")).agg(F.sum("n").alias("n"))
    return out.select("gtd", "amount", "trial", F.concat_ws("/", "gtd", "amount", F.col("trial").cast("string")).alias("seed_id"), "term", "n")


def target_columns(cells: DataFrame, gtd: DataFrame) -> DataFrame:
    """``column_id, hits``: columns with over half of the domain, or with over half of their terms in it."""
    n = gtd.agg(F.count("*").alias("n_gtd"))
    size = cells.groupBy("column_id").agg(F.count("*").alias("n_terms"))
    met = cells.join(gtd.select("term"), "term").groupBy("column_id").agg(F.count("*").alias("hits"))
    return met.join(size, "column_id").crossJoin(n).where("2 * hits > n_gtd OR 2 * hits > n_terms").select("column_id", "hits")


def sparsify(cells: DataFrame, gtd: DataFrame, x: float, trial: int = 1) -> DataFrame:
    """Cells without floor(x * hits) of the domain's terms in each target column, chosen by digest."""
    inside = cells.join(gtd.select("term"), "term").join(target_columns(cells, gtd), "column_id")
    rank = F.row_number().over(Window.partitionBy("column_id").orderBy(_order("column_id", "term", F.lit(str(trial))), "term"))
    gone = inside.withColumn("rank", rank).where(F.col("rank") <= F.floor(F.round(F.col("hits") * x, 6))).select("column_id", "term")
    return cells.join(gone, ["column_id", "term"], "left_anti")


def sparsified_variants(cells: DataFrame, gtds: DataFrame, percents: Sequence[int], trials: int) -> DataFrame:
    """``variant, column_id, term``: the corpus once for each domain, share and trial, thinned as by :func:`sparsify`.

    Columns and terms carry their variant's name, so variants share nothing and the engine takes all of them in one run.
    """
    n = gtds.groupBy("gtd").agg(F.count("*").alias("n_gtd"))
    size = cells.groupBy("column_id").agg(F.count("*").alias("n_terms"))
    inside = cells.join(gtds, "term")
    hits = inside.groupBy("gtd", "column_id").agg(F.count("*").alias("hits")).join(size, "column_id").join(n, "gtd").where("2 * hits > n_gtd OR 2 * hits > n_terms")
    grid = F.explode(F.array(*[F.struct(F.lit(p).alias("percent"), F.lit(t).alias("trial")) for p in percents for t in range(1, trials + 1)]))
    per = inside.join(hits.select("gtd", "column_id", "hits"), ["gtd", "column_id"]).select("*", grid.alias("g")).select("gtd", "column_id", "term", "hits", "g.*")
    order = Window.partitionBy("gtd", "column_id", "percent", "trial").orderBy(_order("column_id", "term", F.col("trial").cast("string")), "term")
    gone = per.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= F.floor(F.col("hits") * F.col("percent") / 100))
    name = F.concat_ws("/", "gtd", F.col("percent").cast("string"), F.col("trial").cast("string")).alias("variant")
    variants = gtds.select("gtd").distinct().select("gtd", grid.alias("g")).select("gtd", "g.*").select(name)
    left = cells.crossJoin(F.broadcast(variants)).join(gone.select(name, "column_id", "term"), ["variant", "column_id", "term"], "left_anti")  # as many rows as variants have by design
    return left.select("variant", F.concat_ws("|", "variant", "column_id").alias("column_id"), F.concat_ws("|", "variant", "term").alias("term"))


def misspelled(cells: DataFrame, gtd: DataFrame, column_id: str = "noise/misspelled") -> DataFrame:
    """One more column that holds the domain and a corrupted form of each term."""
    wrong = F.translate("term", "AEIOU", "EIOUA")
    extra = gtd.select(F.explode(F.array("term", wrong)).alias("term")).distinct().select(F.lit(column_id).alias("column_id"), "term")
    return cells.unionByName(extra)


def _digest(salt: str, column: str = "term") -> Column:
    """A number below 2^24 that Spark and SQL make alike."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", column, F.lit(salt))), 1, 6), 16, 10).cast("int")


def bridged(cells: DataFrame, gtd: DataFrame) -> DataFrame:
    """The domain in two parts of about three and two fifths that never share a column, but for one term of the second in one column of the first."""
    parted = gtd.select("term", F.when(_digest("side") % 5 < 3, F.lit("a")).otherwise(F.lit("b")).alias("side"))
    spread = parted.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(9)))).where((_digest("row") + F.col("k")) % 5 != 0)
    columns = spread.select(F.concat(F.lit("bridge."), "side", F.lit("/"), F.col("k").cast("string")).alias("column_id"), "term")
    bridge = parted.where("side = 'b'").agg(F.min("term").alias("term")).where("term is not null").select(F.lit("bridge.a/0").alias("column_id"), "term")
    rest = cells.join(gtd.select("term"), "term", "left_anti")
    return rest.unionByName(columns).unionByName(bridge).distinct()


def heterogeneous(gtds: DataFrame, names: Sequence[str], columns: int = 120, tenths: int = 4) -> DataFrame:
    """Columns that hold a few tenths of one domain, every other one with as much of a second domain: incomplete and mixed."""
    k = F.explode(F.sequence(F.lit(0), F.lit(columns - 1)))
    parts = None
    for i, name in enumerate(names):
        own = gtds.where(F.col("gtd") == name).select("term", k.alias("k"))
        first, second = F.col("k") % len(names) == i, (F.col("k") % 2 == 1) & (F.floor(F.col("k") / len(names)) % len(names) == i)
        part = own.where((first | second) & ((_digest("het") + F.col("k") * 7919) % 10 < tenths)).select(F.concat(F.lit("het/"), F.col("k").cast("string")).alias("column_id"), "term")
        parts = part if parts is None else parts.unionByName(part)
    return parts.distinct()


def overlapping(gtds: DataFrame, pairs: Sequence[tuple[str, str]], columns: int = 40, tenths: int = 8) -> tuple[DataFrame, DataFrame]:
    """(cells, true domains) where domains share terms: each is the union of two known ones, and its columns hold most of both."""
    cells = truth = None
    for first, second in pairs:
        name = f"{first}+{second}"
        own = gtds.where(F.col("gtd").isin(first, second)).select(F.lit(name).alias("gtd"), "term").distinct()
        part = own.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(columns - 1)))).where((_digest("over") + F.col("k") * 7919) % 10 < tenths)
        part = part.select(F.concat(F.lit(f"over.{name}/"), F.col("k").cast("string")).alias("column_id"), "term")
        cells, truth = (part, own) if cells is None else (cells.unionByName(part), truth.unionByName(own))
    return cells, truth


def ambiguous(cells: DataFrame, names: str = "cust.name/", adjectives: str = "part.adj/") -> DataFrame:
    """Forty columns of customer names with a few adjectives among them, and ten of nations with hub terms."""
    pick = lambda prefix: cells.where(F.col("column_id").startswith(prefix)).select("term").distinct()
    deal = lambda df, label, n, every: df.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).where((_digest("a") + F.col("k") * 7) % every == 0).select(F.concat(F.lit(label), F.col("k").cast("string")).alias("column_id"), "term")
    surnames = deal(pick(names), "ambig.surname/", 40, 25).unionByName(deal(pick(adjectives), "ambig.surname/", 40, 2))
    hubs = cells.sparkSession.createDataFrame([(f"HUB{i}",) for i in range(6)], "term string")
    spread = hubs.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(19)))).where("k % 2 = 0").select(F.concat(F.lit("ambig.hub/"), F.col("k").cast("string")).alias("column_id"), "term")
    places = deal(pick("nation.by_region/"), "ambig.place/", 10, 3).unionByName(deal(hubs, "ambig.place/", 10, 2))
    return cells.unionByName(surnames).unionByName(spread).unionByName(places).distinct()


def nested_sample(eqs: DataFrame, percent: int) -> DataFrame:
    """Classes in the first ``percent`` hundredths by digest of their representative; samples are nested."""
    return eqs.where(F.conv(F.substring(F.md5("rep"), 1, 6), 16, 10).cast("bigint") * 100 < percent * (1 << 24))
