"""The registered core queries and their oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coldom import oracles as O
from coldom.operators import annotate, baselines, domains, metrics, pruning, relational, seeded, signatures, similarity, workloads
from coldom.operators.equivalence import classes
from coldom.plans.discovery import Discovery, Params, described, discover
from coldom.plans.durable import durable
from coldom.sources import corpus

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

SHORT = {"first": "first_block", "before": "before_noise", "local": "column_local"}
SHARES, SIZES = tuple(range(10, 100, 10)), (5, 10, 15)
OVERLAPS = (("nation", "source"), ("brand", "source"))
MIXED = ("nation", "brand", "type", "source")


def put(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def star(spark: SparkSession, d: str, **params) -> Discovery:
    return discover(corpus.build(spark, d), Params(**params))


def reps(run: Discovery, df: DataFrame, **columns: str) -> DataFrame:
    """``df`` with class ids replaced by representative terms: ``columns`` maps id column to new name."""
    for old, new in columns.items():
        df = df.join(run.eqs.select(F.col("eq_id").alias(old), F.col("rep").alias(new)), old).drop(old)
    return df


def all_columns(run: Discovery, df: DataFrame) -> DataFrame:
    """Rows of owner columns for every column of equal content."""
    owners = run.column_owners.select(F.col("column_id").alias("own_id"), F.col("owner").alias("column_id"))
    return df.join(owners, "column_id").drop("column_id").withColumnRenamed("own_id", "column_id")


def keyed_by_terms(domain_terms: DataFrame) -> DataFrame:
    """Domains named by their sorted terms, so that ties mean the same everywhere."""
    names = domain_terms.groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("term"))).alias("dom"))
    return domain_terms.join(names, "domain_id").select(F.col("dom").alias("domain_id"), "term")


# --- corpora and classes -------------------------------------------------------------------------

def stats_of(cells: DataFrame) -> DataFrame:
    """Statistics of a corpus that is built once."""
    once = durable(cells)
    return metrics.corpus_stats(once, classes(once).eqs)


put("corpus_stats", lambda s, d: stats_of(corpus.build(s, d)), O.classes().query("SELECT (SELECT count(DISTINCT column_id) FROM cells) AS n_columns, (SELECT count(DISTINCT term) FROM cells) AS n_terms, (SELECT count(*) FROM cells) AS n_cells, (SELECT count(*) FROM eqs) AS n_eqs"))
put("words_stats", lambda s, d: stats_of(corpus.words(s, d)), O.classes(O.Plan(O.words_sql())).query("SELECT (SELECT count(DISTINCT column_id) FROM cells) AS n_columns, (SELECT count(DISTINCT term) FROM cells) AS n_terms, (SELECT count(*) FROM cells) AS n_cells, (SELECT count(*) FROM eqs) AS n_eqs"))
_WEB = r"SELECT DISTINCT column_id, upper(replace(trim(term, ' '), 'ß', 'ss')) AS term FROM (SELECT 'web.nav/' || CAST(page_id AS VARCHAR) AS column_id, unnest(regexp_extract_all(html, '<li>\s*<a[^>]*>([^<]+)</a>', 1)) AS term FROM pages UNION ALL SELECT 'web.host/' || regexp_extract(host, '\.([a-z]+)$', 1), host FROM (SELECT regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:]+)', 1) AS host FROM pages)) WHERE term IS NOT NULL AND term <> ''"
put("web_stats", lambda s, d: stats_of(corpus.web(s, d)), O.classes(O.Plan(_WEB)).query("SELECT (SELECT count(DISTINCT column_id) FROM cells) AS n_columns, (SELECT count(DISTINCT term) FROM cells) AS n_terms, (SELECT count(*) FROM cells) AS n_cells, (SELECT count(*) FROM eqs) AS n_eqs"))


def table_stats(spark: SparkSession, d: str) -> DataFrame:
    """Tables, rows, columns and terms by slice: every table that the slice's columns come from is counted once."""
    out = None
    for name in (*corpus.SLICES, "star"):
        specs = corpus.families(name)
        used = sorted({t for s in specs for t in s.tables})
        rows = None
        for t in used:
            n = corpus.table(spark, d, t).agg(F.count("*").alias("n"))
            rows = n if rows is None else rows.unionByName(n)
        once = durable(corpus.build(spark, d, specs))
        part = metrics.corpus_stats(once, classes(once).eqs).crossJoin(rows.agg(F.count("*").alias("n_tables"), F.sum("n").alias("n_rows"))).select(F.lit(name).alias("slice"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def _table_stats_sql() -> str:
    parts = []
    for name in (*corpus.SLICES, "star"):
        used = sorted({t for s in corpus.families(name) for t in s.tables})
        rows = " + ".join(f"(SELECT count(*) FROM {t})" for t in used)
        inner = O.classes(O.Plan(O.cells_sql(corpus.families(name)))).query(f"SELECT '{name}' AS slice, (SELECT count(DISTINCT column_id) FROM cells) AS n_columns, (SELECT count(DISTINCT term) FROM cells) AS n_terms, (SELECT count(*) FROM cells) AS n_cells, (SELECT count(*) FROM eqs) AS n_eqs, {len(used)}::BIGINT AS n_tables, {rows} AS n_rows")
        parts.append(f"SELECT * FROM ({inner})")
    return " UNION ALL ".join(parts)


put("table_stats", table_stats, _table_stats_sql())
put("dialog_stats", lambda s, d: stats_of(corpus.dialog(s, d)), O.classes(O.Plan(f"SELECT DISTINCT 'dialog/' || role || '/' || CAST(turn AS VARCHAR) AS column_id, term FROM (SELECT role, turn, unnest(regexp_split_to_array(lower(text), '{corpus.WORD_BREAK}')) AS term FROM conversations) WHERE term <> ''")).query("SELECT (SELECT count(DISTINCT column_id) FROM cells) AS n_columns, (SELECT count(DISTINCT term) FROM cells) AS n_terms, (SELECT count(*) FROM cells) AS n_cells, (SELECT count(*) FROM eqs) AS n_eqs"))


def text_columns(spark: SparkSession, d: str) -> DataFrame:
    """Attributes of a wide table as columns; those that are mostly numbers go."""
    specs = (corpus.Spec("part.size", ("part",), "p_brand", "cast(p_size AS VARCHAR(10))"), corpus.Spec("part.brand", ("part",), "p_size", "p_brand"), corpus.Spec("customer.key", ("customer",), "c_nationkey", "cast(c_custkey AS VARCHAR(20))"))
    return corpus.text_columns(corpus.build(spark, d, specs)).groupBy("column_id").agg(F.count("*").alias("n_terms"))


put("text_columns", text_columns, "SELECT column_id, count(*) AS n_terms FROM (SELECT DISTINCT column_id, term FROM (SELECT 'part.size/' || p_brand AS column_id, CAST(p_size AS VARCHAR) AS term FROM part UNION ALL SELECT 'part.brand/' || CAST(p_size AS VARCHAR), upper(p_brand) FROM part UNION ALL SELECT 'customer.key/' || CAST(c_nationkey AS VARCHAR), CAST(c_custkey AS VARCHAR) FROM customer)) GROUP BY 1 HAVING avg(CASE WHEN try_cast(term AS DOUBLE) IS NULL THEN 1 ELSE 0 END) > 0.5")
put("equivalence_classes", lambda s, d: classes(corpus.build(s, d)).eqs.select("rep", "n_terms", "n_cols"), O.classes().query("SELECT rep, n_terms, n_cols FROM eqs"))
put("equivalence_classes_exact", lambda s, d: classes(corpus.build(s, d), "array").eq_terms.select("rep", "term"), O.classes().query("SELECT rep, term FROM eqt"))
put("eq_reduction", lambda s, d: metrics.eq_reduction(classes(corpus.build(s, d)).eqs), O.classes().query("SELECT n_terms, count(*) AS n_eqs FROM eqs GROUP BY 1"))


def pair_names(run: Discovery, df: DataFrame, *more: str) -> DataFrame:
    named = reps(run, df, a="ra", b="rb")
    return named.select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b"), *more)


def cooccurrence_pairs(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    return pair_names(run, run.scored, "inter", "uni", F.round("sim", 9).alias("sim"))


put("cooccurrence_pairs", cooccurrence_pairs, O.scored().query("SELECT a, b, inter::BIGINT AS inter, uni::BIGINT AS uni, round(sim, 9) AS sim FROM scored"))


def heavy_columns(spark: SparkSession, d: str) -> DataFrame:
    """The same counts with columns cut into buckets of four classes: the way for columns of very many classes."""
    run = star(spark, d)
    return pair_names(run, similarity.cooccurrence(run.members, heavy=4), "inter")


put("cooccurrence_bucketed", heavy_columns, O.scored().query("SELECT a, b, inter::BIGINT AS inter FROM scored"))


def similarity_variants(spark: SparkSession, d: str) -> DataFrame:
    """All similarities of all pairs; containment in both directions, and the harmonic mean of the two as a user's own."""
    run = star(spark, d)
    pairs = run.scored.select("a", "b", "inter")
    n = run.eq_columns.select("column_id").distinct().count()
    own = lambda i, na, nb, _: 2 / (na / i + nb / i)
    out = None
    for kind in ("jaccard", "dice", "overlap", "cosine", "npmi", "own"):
        scored = similarity.score(pairs, run.eqs, own if kind == "own" else kind, n)
        part = pair_names(run, scored, F.lit(kind).alias("kind"), F.round("sim", 6).alias("sim"))
        out = part if out is None else out.unionByName(part)
    held = reps(run, similarity.score(pairs, run.eqs, "containment"), a="ra", b="rb")
    for a, b, sim in (("ra", "rb", "sim"), ("rb", "ra", "sim_back")):
        out = out.unionByName(held.select(F.col(a).alias("a"), F.col(b).alias("b"), F.lit("containment").alias("kind"), F.round(sim, 6).alias("sim")))
    return out


_NC = "(SELECT count(DISTINCT column_id) FROM cells)"
put("similarity_variants", similarity_variants, O.scored().query(f"SELECT a, b, kind, round(sim, 6) AS sim FROM (SELECT a, b, 'jaccard' AS kind, inter::DOUBLE / uni AS sim FROM scored UNION ALL SELECT a, b, 'dice', 2.0 * inter / (na + nb) FROM scored UNION ALL SELECT a, b, 'own', 2.0 * inter / (na + nb) FROM scored UNION ALL SELECT a, b, 'overlap', inter::DOUBLE / least(na, nb) FROM scored UNION ALL SELECT a, b, 'cosine', inter / sqrt(na * nb) FROM scored UNION ALL SELECT a, b, 'containment', inter::DOUBLE / na FROM scored UNION ALL SELECT b, a, 'containment', inter::DOUBLE / nb FROM scored UNION ALL SELECT a, b, 'npmi', CASE WHEN inter = {_NC} THEN 1 ELSE (ln(inter::DOUBLE * {_NC} / (na * nb)) / -ln(inter::DOUBLE / {_NC}) + 1) / 2 END FROM scored)"))
put("pair_cost_estimate", lambda s, d: similarity.estimate(classes(corpus.build(s, d)).eq_columns), O.classes().query("SELECT count(*) AS n_columns, sum(k)::BIGINT AS n_cells, sum(k * (k - 1) // 2)::BIGINT AS n_pairs, max(k) AS largest FROM (SELECT column_id, count(*) AS k FROM eqc GROUP BY 1)"))


def jaccard_top_neighbours(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    named = reps(run, run.signatures.where("eq_id <> nbr_id"), eq_id="eq", nbr_id="nbr").select(F.col("eq").alias("eq_id"), F.col("nbr").alias("nbr_id"), "sim")
    return signatures.top_neighbours(named, 3).select(F.col("eq_id").alias("eq"), F.col("nbr_id").alias("nbr"), F.round("sim", 9).alias("sim"), "pos")


put("jaccard_top_neighbours", jaccard_top_neighbours, O.signatures().query("SELECT eq, nbr, round(sim, 9) AS sim, pos::INTEGER AS pos FROM (SELECT *, row_number() OVER (PARTITION BY eq ORDER BY sim DESC, nbr) AS pos FROM sig WHERE eq <> nbr) WHERE pos <= 3"))


def signature_levels(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    return reps(run, signatures.levels(run.signatures), eq_id="eq").select("eq", F.round("sim", 9).alias("sim"), "n", "w", "block_no")


put("signature_levels", signature_levels, O.signatures().query("SELECT eq, round(sim, 9) AS sim, n, w, block_no FROM lev"))
put("signature_blocks", lambda s, d: (lambda r: reps(r, r.blocks, eq_id="eq", nbr_id="nbr").select("eq", "block_no", "nbr", "nbr_terms"))(star(s, d)), O.signatures().query("SELECT eq, block_no, nbr, nbr_terms::BIGINT AS nbr_terms FROM blk"))
put("block_stats", lambda s, d: (lambda r: reps(r, signatures.block_stats(r.signatures), eq_id="eq").select("eq", "block_no", "w", "n"))(star(s, d)), O.signatures().query("SELECT eq, block_no, sum(nbr_terms)::BIGINT AS w, count(*) AS n FROM blk GROUP BY 1, 2"))

# --- pruning, expansion, domains -----------------------------------------------------------------


def robust_query(strategy: str, leading: str = "keep_first") -> Query:
    def f(spark: SparkSession, d: str) -> DataFrame:
        run = star(spark, d)
        kept = pruning.robust(run.blocks, strategy, leading_noise=leading)
        return reps(run, kept, eq_id="eq", nbr_id="nbr").select("eq", "nbr", "block_no")

    return f


for _name, _strategy, _leading in (
    ("robust_first_block", "first_block", "keep_first"), ("robust_none", "none", "keep_first"), ("robust_threshold", "threshold", "keep_first"), ("robust_before_noise", "before_noise", "keep_first"),
    ("robust_before_noise_literal", "before_noise", "literal"), ("robust_before_noise_second", "before_noise", "search_from_second"),
):
    put(_name, robust_query(_strategy, _leading), O.kept(_strategy, _leading).query("SELECT eq, nbr, block_no FROM kept"))


def robust_column_local(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    return all_columns(run, reps(run, run.robust.of(run.members), eq_id="eq", nbr_id="nbr")).select("column_id", "eq", "nbr")


def _robust_local_sql() -> str:
    p = O.kept("column_local").add("base", "SELECT column_id, rep FROM eqc")
    name = O.named(p, "column_local", "base", "_q")
    return p.query(f"SELECT column_id, eq, nbr FROM {name}")


put("robust_column_local", robust_column_local, _robust_local_sql())


def expand_query(**params) -> Query:
    def f(spark: SparkSession, d: str) -> DataFrame:
        run = star(spark, d, **params)
        return all_columns(run, reps(run, run.expanded, eq_id="rep")).where("round_added > 0").select("column_id", "rep", "round_added")

    return f


ADDED = "SELECT column_id, rep, round_added FROM expanded WHERE round_added > 0"
put("expand_single", expand_query(rounds=1), O.expanded("column_local", 1).query(ADDED))
put("expand_none", lambda s, d: (lambda r: all_columns(r, r.expanded).groupBy("column_id").agg(F.count("*").alias("n")))(star(s, d, rounds=0)), O.classes().query("SELECT column_id, count(*) AS n FROM eqc GROUP BY 1"))


def local_query(**params) -> Query:
    def f(spark: SparkSession, d: str) -> DataFrame:
        run = star(spark, d, **params)
        named = reps(run, run.local, eq_id="rep").groupBy("column_id", "local_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("rep"))).alias("dom"), F.sum("n_terms").alias("n_terms"))
        return all_columns(run, named).select("column_id", "dom", "n_terms")

    return f


for _short, _strategy in SHORT.items():
    put(f"expand_iterative_{_short}", expand_query(pruning=_strategy), O.expanded(_strategy).query(ADDED))
    put(f"local_domains_{_short}", local_query(pruning=_strategy), O.local(_strategy).query("SELECT column_id, dom, w::BIGINT AS n_terms FROM held"))
    put(f"strong_domains_{_short}", lambda s, d, k=_strategy: described(star(s, d, pruning=k)), O.strong(_strategy).query(O.DESCRIBED))
put("local_domains_contraction", local_query(components="contraction"), O.local("column_local").query("SELECT column_id, dom, w::BIGINT AS n_terms FROM held"))


def domain_supports(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    members, owners = domains.contents(run.local)
    sup = domains.supports(members, owners, run.weights, {"sup_strong": 0.5, "sup_type": 0.1})
    named = reps(run, members, eq_id="rep").groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("rep"))).alias("dom"))
    return named.join(sup, "domain_id").select("dom", "sup_strong", "sup_type")


put("domain_support", lambda s, d: domain_supports(s, d).select("dom", "sup_strong"), O.supports(O.local("column_local")).query("SELECT dom, sup_strong FROM sup"))
put("type_frequency", lambda s, d: domain_supports(s, d).select("dom", "sup_type"), O.supports(O.local("column_local")).query("SELECT dom, sup_type FROM sup"))


def strong_fixed_n(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    members, _ = domains.contents(run.local)
    chosen = domains.strong_by_count(run.local, 20, run.weights)
    named = reps(run, members, eq_id="rep").groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("rep"))).alias("dom"))
    return named.join(chosen, "domain_id").select("dom", "sup_strong")


put("strong_fixed_n", strong_fixed_n, O.supports(O.local("column_local")).query("SELECT dom, sup_strong FROM sup WHERE sup_strong >= 20"))


def identical_domains(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    members, _ = domains.contents(run.local)
    named = reps(run, members, eq_id="rep").groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("rep"))).alias("dom"))
    return named.join(domains.identical_counts(run.local, run.weights), "domain_id").select("dom", "n_cols")


put("identical_domain_counts", identical_domains, O.supports(O.local("column_local")).query("SELECT dom, n_cols FROM owned"))

# --- measures ------------------------------------------------------------------------------------


def domain_scores(spark: SparkSession, d: str) -> DataFrame:
    found = keyed_by_terms(star(spark, d).domain_terms())
    return metrics.scores(found, corpus.truth(spark, d)).withColumnRenamed("domain_id", "terms")


_NAMED = "SELECT s.gtd, t.terms, s.hits, s.n_domain, s.n_gtd, s.precision, s.recall, s.f1 FROM sc s JOIN (SELECT dom, string_agg(term, '|' ORDER BY term) AS terms FROM domterms GROUP BY dom) t ON s.dom = t.dom"
put("domain_scores", domain_scores, O.scores(O.strong("column_local")).query(_NAMED))


def best_query(**params) -> Query:
    return lambda s, d: metrics.best_cluster(star(s, d, **params).domain_terms(), corpus.truth(s, d))


put("best_cluster", best_query(), O.scores(O.strong("column_local")).query(O.BEST))


def ablation(settings: dict[str, dict]) -> Query:
    """Best F of every true domain, and the number of clusters, for several settings on shared stages."""

    def f(spark: SparkSession, d: str) -> DataFrame:
        run, truth, out = star(spark, d), corpus.truth(spark, d), None
        run.blocks  # noqa: B018  shared by all settings
        for label, params in settings.items():
            terms = run.with_params(**params).domain_terms()
            part = metrics.best_cluster(terms, truth).crossJoin(metrics.n_clusters(terms)).select(F.lit(label).alias("setting"), "gtd", F.round("best_f", 6).alias("best_f"), "n_clusters")
            out = part if out is None else out.unionByName(part)
        return out

    return f


def ablation_oracle(settings: dict[str, dict]) -> str:
    """One statement per setting, each with its own stages."""
    parts = []
    for label, p in settings.items():
        options = dict(p)
        share, dsim, est = options.pop("share", 2500), options.pop("sim_strong", 5000), options.pop("sim_type", 1000)
        sql = O.scores(O.strong(options.pop("strategy", "column_local"), share, dsim, est, **options)).query(f"SELECT '{label}' AS setting, gtd, round(best_f, 6) AS best_f, (SELECT count(*) FROM strong) AS n_clusters FROM ({O.BEST})")
        parts.append(f"SELECT * FROM ({sql})")
    return " UNION ALL ".join(parts)


PRUNINGS = {k: {"pruning": k} for k in pruning.STRATEGIES}
put("ablation_pruning", ablation(PRUNINGS), ablation_oracle({k: {"strategy": k} for k in PRUNINGS}))
put("ablation_sim_strong", ablation({f"{t}": {"sim_strong": t} for t in (0.25, 0.5, 0.75)}), ablation_oracle({f"{t}": {"sim_strong": int(t * 10000)} for t in (0.25, 0.5, 0.75)}))
put("ablation_share_strong", ablation({f"{t}": {"share_strong": t} for t in (0.1, 0.25, 0.5)}), ablation_oracle({f"{t}": {"share": int(t * 10000)} for t in (0.1, 0.25, 0.5)}))
put("ablation_sim_type", ablation({f"{t}": {"sim_type": t} for t in (0.05, 0.1, 0.2)}), ablation_oracle({f"{t}": {"sim_type": int(t * 10000)} for t in (0.05, 0.1, 0.2)}))
put("ablation_expansion", ablation({"none": {"rounds": 0}, "single": {"rounds": 1}, "iterative": {}}), ablation_oracle({"none": {"rounds": 0}, "single": {"rounds": 1}, "iterative": {}}))


def mean_f_rollup(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for name in corpus.SLICES:
        run = discover(corpus.build(spark, d, corpus.families(name)))
        best = metrics.best_cluster(run.domain_terms(), corpus.truth(spark, d)).select(F.lit(name).alias("slice"), "gtd", "best_f")
        out = best if out is None else out.unionByName(best)
    return metrics.mean_f(out, ["slice"]).select("slice", F.round("mean_f", 6).alias("mean_f"), "n", "level")


def _slice_oracle() -> str:
    parts = []
    for name in corpus.SLICES:
        plan = O.Plan(O.cells_sql(corpus.families(name)))
        parts.append("SELECT * FROM (" + O.scores(O.strong("column_local", plan=plan)).query(f"SELECT '{name}' AS slice, gtd, best_f FROM ({O.BEST})") + ")")
    return "SELECT slice, round(avg(best_f), 6) AS mean_f, count(*) AS n, grouping(slice)::BIGINT AS level FROM (" + " UNION ALL ".join(parts) + ") GROUP BY ROLLUP (slice)"


put("mean_f_rollup", mean_f_rollup, _slice_oracle())
put("pairwise_range", lambda s, d: (lambda r: metrics.pairwise_range(r.scored, r.eqs, r.eq_terms, corpus.truth(s, d)))(star(s, d)), O.scored().add("gt", O.truth_sql()).add("inn", "SELECT DISTINCT gtd, rep FROM eqt JOIN gt ON eqt.term = gt.term").query("SELECT x.gtd, count(*) AS n_pairs, round(min(sim), 9) AS low, round(max(sim), 9) AS high FROM scored JOIN inn x ON a = x.rep JOIN inn y ON b = y.rep AND x.gtd = y.gtd GROUP BY 1"))
put("domain_columns", lambda s, d: metrics.domain_columns(corpus.build(s, d), corpus.truth(s, d)), O.Plan().add("gt", O.truth_sql()).query("SELECT gtd, count(*) AS n_columns, count(*) FILTER (WHERE 2 * hits > n) AS n_majority FROM (SELECT g.gtd, c.column_id, count(*) AS hits, (SELECT count(*) FROM gt x WHERE x.gtd = g.gtd) AS n FROM gt g JOIN cells c ON g.term = c.term GROUP BY 1, 2) GROUP BY 1"))
put("signature_noise", lambda s, d: (lambda r: metrics.signature_noise(r.signatures, r.eq_terms, corpus.truth(s, d)))(star(s, d)), O.signatures().add("gt", O.truth_sql()).add("inn", "SELECT DISTINCT gtd, rep FROM eqt JOIN gt ON eqt.term = gt.term").add("own", "SELECT DISTINCT x.rep AS eq, y.rep AS nbr FROM inn x JOIN inn y ON x.gtd = y.gtd").query("SELECT i.gtd, sum(s.nbr_terms)::BIGINT AS n_pairs, round(sum(CASE WHEN o.eq IS NULL THEN s.nbr_terms ELSE 0 END)::DOUBLE / sum(s.nbr_terms), 9) AS noise FROM sig s JOIN inn i ON s.eq = i.rep LEFT JOIN own o ON s.eq = o.eq AND s.nbr = o.nbr GROUP BY 1"))
put("expansion_gain", lambda s, d: (lambda r: metrics.expansion_gain(all_columns(r, r.expanded)))(star(s, d)), O.expanded("column_local").query("SELECT round_added, count(DISTINCT column_id) AS n_columns, sum(n_terms)::BIGINT AS n_terms FROM expanded GROUP BY 1"))
put("domain_counts", lambda s, d: (lambda r: metrics.domain_counts(r.strong()[1], r.strong()[0]))(star(s, d)), O.strong("column_local").query("SELECT (SELECT count(*) FROM doms) AS n_local, (SELECT count(*) FROM strong) AS n_strong"))
put("dictionary_coverage", lambda s, d: metrics.coverage(corpus.words(s, d), corpus.dictionary(s, d)), O.Plan(O.words_sql()).add("dict", f"SELECT DISTINCT term FROM (SELECT unnest(regexp_split_to_array(lower(text), '{corpus.WORD_BREAK}')) AS term FROM benchmark) WHERE term <> ''").query("SELECT count(*) AS n_terms, count(d.term) AS n_known, round(count(d.term)::DOUBLE / count(*), 9) AS share FROM (SELECT DISTINCT term FROM cells) c LEFT JOIN dict d ON c.term = d.term"))

# --- baselines -----------------------------------------------------------------------------------


def sweep_run(spark: SparkSession, d: str) -> tuple[Discovery, DataFrame]:
    run = star(spark, d)
    return run, baselines.sweep_candidates(run.scored, run.eqs)


def sweep_candidates(spark: SparkSession, d: str) -> DataFrame:
    run, cand = sweep_run(spark, d)
    return reps(run, cand, eq_id="rep").groupBy("cand_id", "theta", "height").agg(F.concat_ws("|", F.sort_array(F.collect_list("rep"))).alias("dom"), F.sum("n_terms").alias("n_terms")).select("theta", "height", "dom", "n_terms")


_CAND = "SELECT theta, height, string_agg(rep, '|' ORDER BY rep) AS dom, sum(n_terms)::BIGINT AS n_terms FROM cand{} GROUP BY theta, height, cid"
put("sweep_candidates", sweep_candidates, O.sweep(baselines.LEVELS).query(_CAND.format("")))


def sweep_selected(spark: SparkSession, d: str) -> DataFrame:
    run, cand = sweep_run(spark, d)
    kept = baselines.sweep_select(cand, run.eq_columns, 0.7, 5)
    return reps(run, kept, eq_id="rep").groupBy("cand_id", "theta", "height").agg(F.concat_ws("|", F.sort_array(F.collect_list("rep"))).alias("dom"), F.sum("n_terms").alias("n_terms")).select("theta", "height", "dom", "n_terms")


put("sweep_selected", sweep_selected, O.with_sizes(O.sweep(baselines.LEVELS)).query(_CAND.format(" WHERE height <= 5 AND cid IN (SELECT cid FROM cbest WHERE round(jaccard, 12) >= 0.7)")))


def sweep_tuned(spark: SparkSession, d: str) -> DataFrame:
    run, cand = sweep_run(spark, d)
    return baselines.sweep_tune(cand, run.eq_columns, run.eq_terms, corpus.truth(spark, d)).select("min_jaccard", "max_height", F.round("mean_f", 6).alias("mean_f"), "n_clusters")


_TUNE = O.with_sizes(O.sweep(baselines.LEVELS)).add("cterms", "SELECT c.cid, e.term FROM cand c JOIN eqt e ON c.rep = e.rep")
put("sweep_tuned", sweep_tuned, O.scores(_TUNE, "cterms", "cid").query("SELECT g.t / 10.0::DOUBLE AS min_jaccard, g.h::INTEGER AS max_height, round(coalesce((SELECT sum(f) FROM (SELECT max(s.f1) AS f FROM sc s JOIN cbest b ON s.dom = b.cid JOIN (SELECT DISTINCT cid, height FROM cand) c ON c.cid = b.cid WHERE round(b.jaccard, 12) >= g.t / 10.0::DOUBLE AND c.height <= g.h GROUP BY s.gtd)), 0) / (SELECT count(*) FROM ng), 6) AS mean_f, (SELECT count(*) FROM cbest b JOIN (SELECT DISTINCT cid, height FROM cand) c ON c.cid = b.cid WHERE round(b.jaccard, 12) >= g.t / 10.0::DOUBLE AND c.height <= g.h) AS n_clusters FROM (SELECT t, h FROM range(1, 10) a(t), (VALUES (1), (3), (5), (7)) b(h)) g"))


def compare_methods(spark: SparkSession, d: str) -> DataFrame:
    """Engine against the sweep baseline at threshold 0 and 0.7: wins, ties and losses over the true domains."""
    run, cand = sweep_run(spark, d)
    truth = corpus.truth(spark, d)
    ours = metrics.best_cluster(run.domain_terms(), truth)
    out = None
    for theta in (0.0, 0.7):
        kept = baselines.sweep_select(cand, run.eq_columns, theta)
        terms = kept.join(run.eq_terms, "eq_id").select(F.col("cand_id").alias("domain_id"), "term")
        part = metrics.compare(ours, metrics.best_cluster(terms, truth)).select(F.lit(theta).alias("min_jaccard"), "*")
        out = part if out is None else out.unionByName(part)
    return out


_CMP = O.with_sweep(O.scores(O.strong("column_local")).add("ours", O.BEST), baselines.LEVELS)
_CMP.add("theirs", "SELECT th.m AS min_jaccard, g.gtd, coalesce(max(s.f1) FILTER (WHERE th.m = 0 OR round(b.jaccard, 12) >= th.m), 0) AS f FROM (VALUES (0.0::DOUBLE), (0.7::DOUBLE)) th(m) CROSS JOIN ng g LEFT JOIN csc s ON g.gtd = s.gtd LEFT JOIN cbest b ON s.cid = b.cid GROUP BY 1, 2")
put("compare_with_sweep", compare_methods, _CMP.query("SELECT t.min_jaccard, count(*) FILTER (WHERE o.best_f > t.f) AS wins, count(*) FILTER (WHERE o.best_f = t.f) AS ties, count(*) FILTER (WHERE o.best_f < t.f) AS losses FROM theirs t JOIN ours o ON t.gtd = o.gtd GROUP BY 1"))


def method_rows(run: Discovery, label: str, truth: DataFrame) -> DataFrame:
    """``corpus, method, gtd, best_f, n_clusters``: the engine, all sweep candidates, and the sweep at its best threshold and height, over the true domains that the corpus meets."""
    met = durable(truth.join(truth.join(run.cells, "term", "left_semi").select("gtd").distinct(), "gtd", "left_semi"))
    cand = durable(baselines.sweep_candidates(run.scored, run.eqs))
    best = baselines.sweep_tune(cand, run.eq_columns, run.eq_terms, met).first()
    in_terms = lambda kept: kept.join(run.eq_terms, "eq_id").select(F.col("cand_id").alias("domain_id"), "term")
    found = {"engine": run.domain_terms(), "sweep": in_terms(cand), "sweep_tuned": in_terms(baselines.sweep_select(cand, run.eq_columns, best["min_jaccard"], best["max_height"]))}
    out = None
    for method, terms in found.items():
        part = metrics.best_cluster(terms, met).crossJoin(metrics.n_clusters(terms)).select(F.lit(label).alias("corpus"), F.lit(method).alias("method"), "gtd", F.round("best_f", 6).alias("best_f"), "n_clusters")
        out = part if out is None else out.unionByName(part)
    return out


def methods_per_slice(spark: SparkSession, d: str) -> DataFrame:
    """The three methods on every slice of the star corpus and on all of it."""
    out, truth = None, corpus.truth(spark, d)
    for name in (*corpus.SLICES, "star"):
        part = method_rows(discover(corpus.build(spark, d, corpus.families(name))), name, truth)
        out = part if out is None else out.unionByName(part)
    return out


def methods_on_hard_columns(spark: SparkSession, d: str) -> DataFrame:
    """The three methods where columns are incomplete and mixed (``heterogeneous``), where names are ambiguous and hubs join domains (``ambiguous``), and where domains share many terms (``overlapping``)."""
    truth = durable(corpus.truth(spark, d))
    mixed = method_rows(discover(workloads.heterogeneous(truth, MIXED)), "heterogeneous", truth)
    cells, own = workloads.overlapping(truth, OVERLAPS)
    both = mixed.unionByName(method_rows(discover(workloads.ambiguous(corpus.build(spark, d))), "ambiguous", truth))
    return both.unionByName(method_rows(discover(cells), "overlapping", own))


def _joined(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({p})" for p in parts)


put("methods_per_slice", methods_per_slice, _joined([O.methods(n, O.Plan(O.cells_sql(corpus.families(n))), baselines.LEVELS) for n in (*corpus.SLICES, "star")]))
_OVER, _OVER_TRUTH = O.overlapping_sql(OVERLAPS)
put("methods_on_hard_columns", methods_on_hard_columns, _joined([O.methods("heterogeneous", O.Plan(O.heterogeneous_sql(MIXED)), baselines.LEVELS), O.methods("ambiguous", O.Plan(O.ambiguous_sql()), baselines.LEVELS), O.methods("overlapping", O.Plan(_OVER), baselines.LEVELS, _OVER_TRUTH)]))
_OWNED = "SELECT column_id, n, min(column_id) OVER (PARTITION BY terms) AS owner FROM (SELECT column_id, count(*) AS n, list_sort(list(term)) AS terms FROM cells GROUP BY 1)"
put("overlap_union_pairs", lambda s, d: (lambda r: baselines.overlaps_with_copies(r.members, r.column_owners, 0.5))(star(s, d)), O.Plan().add("nn", _OWNED).add("own", "SELECT c.column_id, c.term FROM cells c JOIN nn ON c.column_id = nn.column_id AND nn.owner = nn.column_id").add("mm", "SELECT x.column_id AS a, y.column_id AS b, count(*) AS inter FROM own x JOIN own y ON x.term = y.term AND x.column_id < y.column_id GROUP BY 1, 2").query("SELECT a, b, inter, x.n + y.n - inter AS uni FROM mm JOIN nn x ON a = x.column_id JOIN nn y ON b = y.column_id WHERE 2 * inter >= x.n + y.n - inter UNION ALL SELECT owner, column_id, n, n FROM nn WHERE owner <> column_id"))
put("name_groups", lambda s, d: baselines.by_name(corpus.columns_meta(corpus.build(s, d))), O.Plan().query("SELECT lower(split_part(column_id, '/', 1)) AS attribute, count(DISTINCT column_id) AS n_columns FROM cells GROUP BY 1"))


# --- seeds ---------------------------------------------------------------------------------------


def large_domains(spark: SparkSession, d: str) -> DataFrame:
    """True domains of over 20 terms."""
    truth = corpus.truth(spark, d)
    return truth.join(truth.groupBy("gtd").agg(F.count("*").alias("n")).where("n > 20").select("gtd"), "gtd")


def seed_sets(spark: SparkSession, d: str, percents=(), sizes=(), trials: int = 10) -> DataFrame:
    return workloads.sample_seeds(large_domains(spark, d), percents, sizes, trials)


def local_sets(run: Discovery) -> DataFrame:
    """Local domains by class (``domain_id, term, n``), numbered in the order of their sorted and joined terms, which is built once for each domain and not carried by any term."""
    members = durable(domains.contents(run.local)[0])
    names = run.in_terms(members, ["domain_id"]).groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("term"))).alias("dom"))
    numbers = durable(durable(names).orderBy("dom", "domain_id").select("domain_id", F.monotonically_increasing_id().alias("place")))
    return durable(members.join(numbers, "domain_id").select(F.col("place").alias("domain_id"), F.col("eq_id").alias("term"), F.col("n_terms").alias("n")))


def seed_classes(run: Discovery, spark: SparkSession, d: str, percents=(), sizes=(), trials: int = 10) -> DataFrame:
    """:func:`seed_sets` by class."""
    return durable(workloads.seed_counts(large_domains(spark, d), run.eq_terms, percents, sizes, trials))


def opened(run: Discovery, found: DataFrame) -> DataFrame:
    """``seed_id, term`` of seeds that became whole classes."""
    return run.in_terms(found.select("seed_id", F.col("term").alias("eq_id")), ["seed_id"])


def seed_query(method: Callable[[DataFrame, DataFrame], DataFrame], percents=(), sizes=()) -> Query:
    def f(spark: SparkSession, d: str) -> DataFrame:
        run = star(spark, d)
        return opened(run, method(local_sets(run), seed_classes(run, spark, d, percents, sizes)))

    return f


def _seed_plan(percents=(), sizes=(), trials: int = 10) -> O.Plan:
    return O.local_terms().add("big", O.LARGE).add("sd", O.seeds_sql(percents, sizes, trials, "big"))


_P = O.curve(O.seeded(_seed_plan((20,)), "sd"), "sd")
put("seeded_enhance", seed_query(seeded.enhance, (20,)), _P.query(O.enhanced(_P)))
put("sampled_seeds", lambda s, d: seed_sets(s, d, (30,), SIZES), O.Plan("SELECT 1").add("gt", O.truth_sql()).add("big", O.LARGE).query(O.seeds_sql((30,), SIZES, 10, "big")))
put("seed_bootstrap", seed_query(seeded.bootstrap, sizes=(5,)))


def _bootstrap_stages(sizes=(5,)) -> O.Plan:
    p = O.seeded(_seed_plan(sizes=sizes), "sd", "b", "f1", inside=False)
    p.add("cover", "SELECT s.seed_id, s.term, min(r.rank) AS rank FROM sd s JOIN ld l ON s.term = l.term JOIN rkb r ON r.seed_id = s.seed_id AND r.dom = l.dom GROUP BY 1, 2")
    return p.add("boot", "SELECT DISTINCT r.seed_id, l.term FROM rkb r JOIN ld l ON r.dom = l.dom WHERE r.rank = 1 OR (r.seed_id, r.rank) IN (SELECT seed_id, rank FROM cover)")


ORACLES["seed_bootstrap"] = _bootstrap_stages().query("SELECT seed_id, term FROM boot")
put("enhance_small_seeds", seed_query(seeded.enhance_small, sizes=SIZES))
_B = O.curve(O.seeded(_bootstrap_stages(SIZES), "boot", "2"), "boot", "2")
ORACLES["enhance_small_seeds"] = _B.query(O.enhanced(_B, "2"))


def oracle_curve(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    truth = corpus.truth(spark, d).select(F.col("gtd").alias("seed_id"), "term")
    return seeded.curve(local_sets(run), durable(workloads.in_classes(truth, run.eq_terms, ["seed_id"])))


_C = O.curve(O.seeded(O.local_terms().add("sd", "SELECT gtd AS seed_id, term FROM gt"), "sd"), "sd")
put("oracle_curve", oracle_curve, _C.query("SELECT seed_id, rank, size, hits, n_seed, precision, recall, f1 FROM cu"))
GROWTH_ROUNDS = 6


def seed_growth(spark: SparkSession, d: str) -> DataFrame:
    run = star(spark, d)
    return baselines.seed_growth(run.scored, run.eqs, run.eq_terms, seed_sets(spark, d, sizes=SIZES), max_iter=GROWTH_ROUNDS)


def _grown(p: O.Plan) -> O.Plan:
    return O.growth(p, "sd", GROWTH_ROUNDS)


put("seed_growth", seed_growth, _grown(O.scored().add("gt", O.truth_sql()).add("big", O.LARGE).add("sd", O.seeds_sql((), SIZES, 10, "big"))).query("SELECT seed_id, term FROM grown"))


def seed_curve(spark: SparkSession, d: str, percents, sizes, trials: int, grown_trials: int, enhance) -> DataFrame:
    """``method, gtd, amount, mean_f``: seeded union, seed growth (over its trials) and the best single cluster against the whole domain."""
    run, truth = star(spark, d), durable(corpus.truth(spark, d))
    sets, seeds = local_sets(run), seed_classes(run, spark, d, percents, sizes, trials)
    goal = durable(workloads.in_classes(truth, run.eq_terms, ["gtd"]))
    some = seeds.where(F.col("trial") <= grown_trials)
    own = some.where("term is not null").select("seed_id", F.col("term").alias("y"), "n")
    grown = baselines.grown_classes(run.scored, run.eqs, own, max_iter=GROWTH_ROUNDS).withColumnRenamed("y", "term")
    out = None
    for method, found, of in (("engine", enhance(sets, seeds), seeds), ("seed_growth", grown, some)):
        part = metrics.mean_goal_f(found, of, goal).select(F.lit(method).alias("method"), "gtd", "amount", "mean_f")
        out = part if out is None else out.unionByName(part)
    best = metrics.best_cluster(run.domain_terms(), truth).join(seeds.select("gtd", "amount").distinct(), "gtd")
    return out.unionByName(best.select(F.lit("best_cluster").alias("method"), "gtd", "amount", F.round("best_f", 6).alias("mean_f")))


def _seed_curve_sql(plan: O.Plan, found: str, grown_trials: int) -> str:
    p = O.goal_f(plan, found)
    p.add("sdg", f"SELECT * FROM sd WHERE trial <= {grown_trials}")
    O.goal_f(O.growth(p, "sdg", GROWTH_ROUNDS), "grown", "sdg", "2")
    O.supports(p).add("strong", "SELECT dom FROM sup WHERE sup_type > 0 AND 10000 * sup_strong > 2500 * sup_type")
    p.add("domterms", "SELECT p.dom, e.term FROM parts p JOIN eqt e ON p.rep = e.rep WHERE p.dom IN (SELECT dom FROM strong)")
    p.add("bc", "SELECT g.gtd, max(round(2.0 * m.hits / (d.n + g.n), 9)) AS f FROM (SELECT gtd, count(*) AS n FROM gt GROUP BY 1) g LEFT JOIN (SELECT g.gtd, t.dom, count(*) AS hits FROM gt g JOIN domterms t ON g.term = t.term GROUP BY 1, 2) m ON g.gtd = m.gtd LEFT JOIN (SELECT dom, count(*) AS n FROM domterms GROUP BY 1) d ON m.dom = d.dom GROUP BY 1")
    return p.query("SELECT 'engine' AS method, gtd, amount, mean_f FROM goal UNION ALL SELECT 'seed_growth', gtd, amount, mean_f FROM goal2 UNION ALL SELECT 'best_cluster', s.gtd, s.amount, round(coalesce(b.f, 0), 6) FROM (SELECT DISTINCT gtd, amount FROM sd) s JOIN bc b ON s.gtd = b.gtd")


SHARE_TRIALS, GROWN_TRIALS = 100, 10
put("seed_share_curve", lambda s, d: seed_curve(s, d, SHARES, (), SHARE_TRIALS, GROWN_TRIALS, seeded.enhance))
_S = O.curve(O.seeded(_seed_plan(SHARES, (), SHARE_TRIALS), "sd"), "sd")
ORACLES["seed_share_curve"] = _seed_curve_sql(_S.add("enh", O.enhanced(_S)), "enh", GROWN_TRIALS)
put("seed_size_curve", lambda s, d: seed_curve(s, d, (), SIZES, 10, 10, seeded.enhance_small))
_Z = O.curve(O.seeded(_bootstrap_stages(SIZES), "boot", "2"), "boot", "2")
ORACLES["seed_size_curve"] = _seed_curve_sql(_Z.add("enh", O.enhanced(_Z, "2")), "enh", 10)


def foreign_seeds(spark: SparkSession, d: str) -> DataFrame:
    """Seeds from elsewhere: the strong domains of one slice, and a list of the user's own, enhanced over all columns."""
    inside = keyed_by_terms(discover(corpus.build(spark, d, corpus.families("trade"))).domain_terms()).select(F.concat(F.lit("trade:"), "domain_id").alias("seed_id"), "term")
    own = spark.createDataFrame([("own", "AFRICA"), ("own", "ASIA"), ("own", "NOT A TERM")], "seed_id string, term string")
    run = star(spark, d)
    seeds = durable(workloads.in_classes(inside.unionByName(own), run.eq_terms, ["seed_id"]))
    return opened(run, seeded.enhance(local_sets(run), seeds))


def _foreign_sql() -> str:
    trade = O.strong("column_local", plan=O.Plan(O.cells_sql(corpus.families("trade")))).query("SELECT 'trade:' || t.terms AS seed_id, d.term FROM domterms d JOIN (SELECT dom, string_agg(term, '|' ORDER BY term) AS terms FROM domterms GROUP BY dom) t ON d.dom = t.dom")
    p = O.local_terms().add("sd", f"SELECT * FROM ({trade}) UNION ALL SELECT 'own', unnest(['AFRICA', 'ASIA', 'NOT A TERM'])")
    O.curve(O.seeded(p, "sd"), "sd")
    return p.query(O.enhanced(p))


put("foreign_seeds", foreign_seeds, _foreign_sql())

# --- further workloads ---------------------------------------------------------------------------


def nation(spark: SparkSession, d: str) -> DataFrame:
    return corpus.truth(spark, d).where("gtd = 'nation'")


put("sparsified_columns", lambda s, d: workloads.sparsify(corpus.build(s, d), nation(s, d), 0.3, 1), O.Plan().add("gt", O.truth_sql()).add("tg", "SELECT c.column_id, count(g.term) AS hits FROM cells c LEFT JOIN (SELECT term FROM gt WHERE gtd = 'nation') g ON c.term = g.term GROUP BY 1 HAVING 2 * count(g.term) > (SELECT count(*) FROM gt WHERE gtd = 'nation') OR 2 * count(g.term) > count(*)").add("rk", "SELECT c.column_id, c.term, t.hits, row_number() OVER (PARTITION BY c.column_id ORDER BY md5(c.column_id || ':' || c.term || ':1'), c.term) AS r FROM cells c JOIN gt g ON c.term = g.term AND g.gtd = 'nation' JOIN tg t ON c.column_id = t.column_id").query("SELECT column_id, term FROM cells WHERE (column_id, term) NOT IN (SELECT column_id, term FROM rk WHERE r <= floor(round(hits * 0.3, 6)))"))


SPARSE, SPARSE_TRIALS = (0, 20, 30, 40), 5


def sparsity_curve(spark: SparkSession, d: str) -> DataFrame:
    """``gtd, percent, expansion, mean_f``: mean best F of each large domain when its columns lose that share of it, without, with one and with all expansion rounds.

    All domains, shares and trials are variants of one corpus that share no term, so the engine runs once for each kind of expansion.
    """
    truth = large_domains(spark, d).select("gtd", "term")
    run = discover(workloads.sparsified_variants(durable(corpus.build(spark, d)), durable(truth), SPARSE, SPARSE_TRIALS).select("column_id", "term"), Params(components="contraction"))
    variants = spark.createDataFrame([(p, t) for p in SPARSE for t in range(1, SPARSE_TRIALS + 1)], "percent int, trial int")
    name = F.concat_ws("/", "gtd", F.col("percent").cast("string"), F.col("trial").cast("string"))
    goal = durable(truth.crossJoin(F.broadcast(variants)).select(name.alias("gtd"), F.concat_ws("|", name, "term").alias("term")))
    out = None
    for label, rounds in (("none", 0), ("single", 1), ("iterative", None)):
        best = metrics.best_cluster(run.with_params(rounds=rounds).domain_terms(), goal)
        parts = F.split("gtd", "/")
        mean = best.groupBy(parts[0].alias("gtd"), parts[1].cast("int").alias("percent")).agg(F.round(F.avg("best_f"), 6).alias("mean_f")).select("gtd", "percent", F.lit(label).alias("expansion"), "mean_f")
        out = mean if out is None else out.unionByName(mean)
    return out


put("sparsity_curve", sparsity_curve)


def bridge_case(spark: SparkSession, d: str) -> DataFrame:
    """Two halves with one bridge term: clusters of the engine, and of the sweep at threshold 0, that hold brands."""
    truth = corpus.truth(spark, d).where("gtd = 'brand'")
    run = discover(workloads.bridged(corpus.build(spark, d), truth))
    ours = metrics.scores(run.domain_terms(), truth).agg(F.max("hits").alias("largest"), F.max("f1").alias("best_f")).select(F.lit("engine").alias("method"), "largest", "best_f")
    cand = baselines.sweep_candidates(run.scored, run.eqs)
    theirs = cand.join(run.eq_terms, "eq_id").select(F.col("cand_id").alias("domain_id"), "term")
    return ours.unionByName(metrics.scores(theirs, truth).agg(F.max("hits").alias("largest"), F.max("f1").alias("best_f")).select(F.lit("sweep").alias("method"), "largest", "best_f"))


def _bridge_sql() -> str:
    p = O.with_sweep(O.scores(O.strong("column_local", plan=O.Plan(O.bridged_sql())), truth=f"SELECT * FROM ({O.truth_sql()}) WHERE gtd = 'brand'"), baselines.LEVELS)
    p.add("chit", "SELECT t.cid, count(*) AS hits FROM cterms t JOIN gt g ON t.term = g.term GROUP BY 1")
    return p.query("SELECT 'engine' AS method, max(hits) AS largest, max(f1) AS best_f FROM sc UNION ALL SELECT 'sweep', (SELECT max(hits) FROM chit), (SELECT max(f1) FROM csc)")


put("bridge_case", bridge_case, _bridge_sql())


def ambiguity_case(spark: SparkSession, d: str) -> DataFrame:
    """Best F of every true domain in the corpus with ambiguous names and hubs."""
    run = discover(workloads.ambiguous(corpus.build(spark, d)))
    return metrics.best_cluster(run.domain_terms(), corpus.truth(spark, d))


put("ambiguity_case", ambiguity_case, O.scores(O.strong("column_local", plan=O.Plan(O.ambiguous_sql()))).query(O.BEST))


def ambiguous_terms(spark: SparkSession, d: str) -> DataFrame:
    return keyed_by_terms(star(spark, d).domain_terms()).groupBy("term").agg(F.count("*").alias("n_domains")).where("n_domains > 1")


put("ambiguous_terms", ambiguous_terms, O.strong("column_local").query("SELECT term, count(*) AS n_domains FROM domterms GROUP BY 1 HAVING count(*) > 1"))


def misspelled_case(spark: SparkSession, d: str) -> DataFrame:
    """Strong domains that hold a corrupted region name: none expected."""
    truth = corpus.truth(spark, d).where("gtd = 'region'")
    run = discover(workloads.misspelled(corpus.build(spark, d), truth))
    wrong = truth.select(F.translate("term", "AEIOU", "EIOUA").alias("term")).join(truth, "term", "left_anti")
    return run.domain_terms().join(wrong, "term", "right").groupBy("term").agg(F.count("domain_id").alias("n_strong"))


put("misspelled_case", misspelled_case, O.strong("column_local", plan=O.Plan(O.misspelled_sql())).add("reg", f"SELECT term FROM ({O.truth_sql()}) WHERE gtd = 'region'").query("SELECT w.term, count(d.dom) AS n_strong FROM (SELECT DISTINCT translate(term, 'AEIOU', 'EIOUA') AS term FROM reg WHERE translate(term, 'AEIOU', 'EIOUA') NOT IN (SELECT term FROM reg)) w LEFT JOIN domterms d ON w.term = d.term GROUP BY 1"))


SINGLE = corpus.Spec("supp.name", ("supplier",), "'all'", "s_name")


def single_column_case(spark: SparkSession, d: str) -> DataFrame:
    """A domain seen in one column only is a local domain but never strong."""
    run = discover(corpus.build(spark, d, (*corpus.STAR, SINGLE)))
    in_column = run.cells.where("column_id = 'supp.name/all'").select("term")
    strong = run.domain_terms().join(in_column, "term").agg(F.count("*").alias("n_strong_terms"))
    return run.local_terms().join(in_column, "term").agg(F.count("*").alias("n_local_terms")).crossJoin(strong)


put("single_column_case", single_column_case, O.strong("column_local", plan=O.Plan(O.cells_sql((*corpus.STAR, SINGLE)))).add("own", "SELECT term FROM cells WHERE column_id = 'supp.name/all'").query("SELECT (SELECT count(*) FROM parts p JOIN eqt e ON p.rep = e.rep JOIN own o ON o.term = e.term) AS n_local_terms, (SELECT count(*) FROM domterms d JOIN own o ON o.term = d.term) AS n_strong_terms"))


def eq_vs_term(spark: SparkSession, d: str) -> DataFrame:
    """Strong domains on classes and on single terms, and whether they are the same. Every term stands alone, so its pairs are those of a column squared."""
    cells = durable(corpus.build(spark, d))
    a, b = described(discover(cells)), described(discover(cells, Params(classes="identity")))
    both = a.join(b.select("terms", F.lit(1).alias("found")), "terms", "full")
    return both.select("terms", F.col("n_terms").isNotNull().alias("by_class"), F.col("found").isNotNull().alias("by_term"))


put("eq_vs_term_equality", eq_vs_term, O.strong("column_local").query(f"SELECT terms, true AS by_class, true AS by_term FROM ({O.DESCRIBED})"))


def annotations(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    run = star(spark, d)
    found = keyed_by_terms(run.domain_terms())
    return annotate.annotate_columns(found, run.cells), found


_ANN = "SELECT c.column_id, t.terms AS domain_id, c.hits, c.n_terms FROM (SELECT x.column_id, d.dom, count(*) AS hits, (SELECT count(*) FROM cells y WHERE y.column_id = x.column_id) AS n_terms FROM cells x JOIN domterms d ON x.term = d.term GROUP BY 1, 2) c JOIN (SELECT dom, string_agg(term, '|' ORDER BY term) AS terms FROM domterms GROUP BY dom) t ON c.dom = t.dom WHERE c.hits > 0.5 * c.n_terms"
put("annotate_columns", lambda s, d: annotations(s, d)[0], O.strong("column_local").query(_ANN))
put("collection_summary", lambda s, d: annotate.summary(*annotations(s, d)).drop("examples"), O.strong("column_local").add("ann", _ANN).query("SELECT domain_id, count(DISTINCT column_id) AS n_columns, len(string_split(domain_id, '|')) AS n_terms FROM ann GROUP BY 1"))


def unionable_by_domain(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of columns with a domain in common; columns of equal content are represented by the smallest of them, ``column_owners`` lists the rest."""
    run = star(spark, d)
    found = annotate.annotate_columns(keyed_by_terms(run.domain_terms()), run.cells)
    return annotate.unionable(found, run.column_owners)


put("unionable_by_domain", unionable_by_domain, O.strong("column_local").add("ann", _ANN).add("content", "SELECT column_id, min(column_id) OVER (PARTITION BY terms) AS owner FROM (SELECT column_id, list_sort(list(term)) AS terms FROM cells GROUP BY 1)").add("own", "SELECT a.* FROM ann a JOIN content c ON a.column_id = c.column_id AND c.owner = c.column_id").query("SELECT x.column_id AS a, y.column_id AS b, count(*) AS n_domains FROM own x JOIN own y ON x.domain_id = y.domain_id AND x.column_id < y.column_id GROUP BY 1, 2"))
put("column_owners", lambda s, d: star(s, d).column_owners, O.Plan().query("SELECT column_id, min(column_id) OVER (PARTITION BY terms) AS owner FROM (SELECT column_id, list_sort(list(term)) AS terms FROM cells GROUP BY 1)"))
put("seed_review", lambda s, d: annotate.review(corpus.build(s, d), nation(s, d).where("term < 'NATION_15'"), 0.2), O.Plan().add("gt", O.truth_sql()).query("SELECT column_id, count(g.term) AS n_seed, count(*) AS n_terms, list_sort(list(c.term) FILTER (WHERE g.term IS NULL)) AS others FROM cells c LEFT JOIN (SELECT term FROM gt WHERE gtd = 'nation' AND term < 'NATION_15') g ON c.term = g.term GROUP BY 1 HAVING count(g.term) > 0.2 * count(*)"))


def scale_words(spark: SparkSession, d: str) -> DataFrame:
    """The quadratic cost of nested samples of the word classes, before it is paid: columns, cells and pair rows by share."""
    cells, out = corpus.words(spark, d), None
    base = classes(cells)
    for percent in (10, 50, 100):
        some = workloads.nested_sample(base.eqs, percent)
        members = base.eq_columns.join(some.select("eq_id"), "eq_id")
        part = similarity.estimate(members).select(F.lit(percent).alias("percent"), "n_columns", "n_cells", "n_pairs", "largest")
        out = part if out is None else out.unionByName(part)
    return out


put("scale_words", scale_words, O.classes(O.Plan(O.words_sql())).query("SELECT s.percent, count(*) AS n_columns, sum(k)::BIGINT AS n_cells, sum(k * (k - 1) // 2)::BIGINT AS n_pairs, max(k) AS largest FROM (SELECT p.percent, e.column_id, count(*) AS k FROM eqc e CROSS JOIN (VALUES (10), (50), (100)) p(percent) WHERE ('0x' || substr(md5(e.rep), 1, 6))::BIGINT * 100 < p.percent * 16777216 GROUP BY 1, 2) s GROUP BY 1"))



def word_sample(spark: SparkSession, d: str, percent: int) -> DataFrame:
    """Cells of the classes of the word corpus in the nested sample."""
    cells = durable(corpus.words(spark, d))
    made = classes(cells)
    some = workloads.nested_sample(made.eqs, percent).select("eq_id")
    return cells.join(made.eq_terms.join(some, "eq_id").select("term"), "term").select("column_id", "term")


SCALE_PERCENT = 5


def scale_blocks(spark: SparkSession, d: str) -> DataFrame:
    """Blocks of the sampled word classes: how many neighbours and terms each block has."""
    run = discover(word_sample(spark, d, SCALE_PERCENT))
    return reps(run, signatures.block_stats(run.signatures), eq_id="eq").select("eq", "block_no", "w", "n")


put("scale_blocks", scale_blocks, O.signatures(O.Plan(O.sampled_words_sql(SCALE_PERCENT))).query("SELECT eq, block_no, sum(nbr_terms)::BIGINT AS w, count(*) AS n FROM blk GROUP BY 1, 2"))
put("scale_strong", lambda s, d: described(discover(word_sample(s, d, SCALE_PERCENT), Params(pruning="first_block"))), O.strong("first_block", plan=O.Plan(O.sampled_words_sql(SCALE_PERCENT))).query(O.DESCRIBED))

# --- functions, table functions, streams ---------------------------------------------------------


def sql_blocks(spark: SparkSession, d: str) -> DataFrame:
    """Block numbers by the SQL function over arrays."""
    from coldom.functions import sql_functions

    sql_functions.register(spark)
    run = star(spark, d)
    arrays = reps(run, signatures.levels(run.signatures), eq_id="eq").groupBy("eq").agg(F.sort_array(F.collect_list("sim"), asc=False).alias("v"))
    return arrays.select("eq", F.call_function("block_numbers", "v").alias("blocks"), F.call_function("steepest_drop", "v").alias("stop"))


put("sql_functions_blocks", sql_blocks, O.signatures().add("ordered", "SELECT eq, sim, block_no, round(sim - coalesce(lead(sim) OVER w, 0), 9) AS fall, row_number() OVER w AS pos FROM lev WINDOW w AS (PARTITION BY eq ORDER BY sim DESC)").query("SELECT eq, list(block_no ORDER BY pos) AS blocks, (SELECT min(pos) FROM ordered x WHERE x.eq = o.eq AND x.fall = (SELECT max(fall) FROM ordered y WHERE y.eq = o.eq))::INTEGER AS stop FROM ordered o GROUP BY eq"))


def udtf_blocks(spark: SparkSession, d: str) -> DataFrame:
    """Blocks by the table function; equal to ``signature_blocks``."""
    from coldom.functions import table_functions

    table_functions.register(spark)
    run = star(spark, d)
    named = reps(run, run.signatures, eq_id="eq", nbr_id="nbr").select("eq", "nbr", "sim")
    spark.udtf.register("signature_blocks", table_functions.SignatureBlocks)
    return spark.sql("SELECT eq, block_no, nbr FROM signature_blocks(TABLE({t}) PARTITION BY eq ORDER BY sim DESC)", t=named)


put("udtf_blocks", udtf_blocks, O.signatures().query("SELECT eq, block_no, nbr FROM blk"))


def stream_columns(spark: SparkSession, d: str) -> DataFrame:
    """Cells of the event stream, each once, drained into files; the watermark waits for the whole span, so the order of the files does not matter."""
    import uuid

    from coldom.plans.durable import shared_dir
    from coldom.streaming import incremental

    root = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    events = corpus.table(spark, d, "events")
    events.write.parquet(f"{root}/in")
    cells = incremental.cells_of_events(incremental.event_stream(spark, f"{root}/in"))
    return incremental.drain(incremental.first_cells(cells, incremental.lateness(events)), f"{root}/out").select("column_id", "term")


put("stream_columns", stream_columns, "SELECT DISTINCT 'events.type/' || strftime(ts, '%Y-%m-%d') AS column_id, upper(event_type) AS term FROM events WHERE event_type IS NOT NULL UNION SELECT DISTINCT 'events.props/' || strftime(ts, '%Y-%m-%d'), unnest(json_keys(props)) FROM events WHERE json_valid(props)")

QUERIES |= relational.QUERIES
ORACLES |= relational.ORACLES


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Strong domains of the star corpus with default parameters."""
    return described(star(spark, d))
