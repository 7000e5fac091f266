"""Properties of blocks, classes, components and seeds against plain definitions."""

import random

import duckdb
import pandas as pd
import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from coldom.functions.sql_functions import literal_blocks
from coldom.functions import aggregates, sql_functions, table_functions
from coldom.operators import baselines, domains, equivalence, relational, seeded, signatures, similarity, workloads
from coldom.operators.components import components, components_by_group
from coldom.plans.discovery import Params, described, discover
from coldom.sources import corpus, readers, sinks


def random_cells(spark, seed, n=400, columns=14, terms=60):
    r = random.Random(seed)
    rows = {(f"c{r.randrange(columns)}", f"t{r.randrange(terms)}") for _ in range(n)}
    return spark.createDataFrame(sorted(rows), "column_id string, term string"), rows


@pytest.mark.parametrize("method", ["fingerprint", "array"])
def test_classes_partition_terms(spark, method):
    cells, rows = random_cells(spark, 3, n=120, columns=5)
    made = equivalence.classes(cells, method, verify=True)
    want = {}
    for t in {t for _, t in rows}:
        want.setdefault(frozenset(c for c, x in rows if x == t), set()).add(t)
    got = {}
    for r in made.eq_terms.collect():
        got.setdefault(r.eq_id, set()).add(r.term)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))


@pytest.mark.parametrize("heavy", [2000, 7])
def test_pair_counts(spark, heavy):
    cells, rows = random_cells(spark, 5)
    made = equivalence.classes(cells, "identity")
    names = {r.eq_id: r.rep for r in made.eqs.collect()}
    got = {frozenset((names[r.a], names[r.b])): r.inter for r in similarity.cooccurrence(made.eq_columns, heavy).collect()}
    columns = {}
    for c, t in rows:
        columns.setdefault(t, set()).add(c)
    want = {frozenset((a, b)): len(columns[a] & columns[b]) for a in columns for b in columns if a < b and columns[a] & columns[b]}
    assert got == want


def test_window_blocks_are_literal_blocks(spark):
    r = random.Random(1)
    sigs = {i: sorted({round(r.random(), 2) + 0.01 for _ in range(r.randrange(1, 12))}, reverse=True) for i in range(200)}
    df = spark.createDataFrame([(i, k, v, 1) for i, s in sigs.items() for k, v in enumerate(s)], "eq_id bigint, nbr_id bigint, sim double, nbr_terms bigint")
    got = {}
    for x in signatures.blocks(df).orderBy("eq_id", F.desc("sim")).collect():
        got.setdefault(x.eq_id, []).append(x.block_no)
    assert got == {i: literal_blocks(s) for i, s in sigs.items()}


def test_sql_functions(spark):
    sql_functions.register(spark)
    row = spark.sql("SELECT block_numbers(array(0.9D, 0.5D, 0.4D, 0.1D)) AS b, steepest_drop(array(0.9D, 0.5D, 0.4D)) AS s, jaccard_sets(array('a','b'), array('b','c')) AS j, norm_term(' x ') AS n").first()
    assert list(row.b) == literal_blocks([0.9, 0.5, 0.4, 0.1]) and row.s == 1 and abs(row.j - 1 / 3) < 1e-12 and row.n == "X"


@settings(max_examples=6, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.lists(st.tuples(st.integers(0, 1), st.integers(0, 25), st.integers(0, 25)), max_size=40))
def test_components(spark, edges):
    df = spark.createDataFrame(edges, "k int, src bigint, dst bigint")
    adjacent = {}
    for k, a, b in edges:
        if a != b:
            adjacent.setdefault((k, a), set()).add((k, b))
            adjacent.setdefault((k, b), set()).add((k, a))
    want = {}
    for node in adjacent:
        seen, todo = {node}, [node]
        while todo:
            for o in adjacent[todo.pop()] - seen:
                seen.add(o)
                todo.append(o)
        want[node] = min(seen)[1]
    got = {(r.k, r.node): r.component for r in components(df, keys=["k"]).collect()}
    assert got == want
    grouped = {(r.k, r.node): r.component for r in components_by_group(df.where("src <> dst"), "src", "dst", ["k"]).collect()}
    assert grouped == want


def test_long_chain(spark):
    df = spark.range(300).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"))
    assert {r.component for r in components(df).collect()} == {0}


def test_seeded_union_against_loop(spark):
    r = random.Random(8)
    sets = {f"d{i:02d}": {f"t{r.randrange(25)}" for _ in range(r.randrange(2, 9))} for i in range(12)}
    seed = {f"t{i}" for i in range(8)}
    domains = spark.createDataFrame([(d, t) for d, s in sets.items() for t in s], "domain_id string, term string")
    seeds = spark.createDataFrame([("s", t) for t in seed], "seed_id string, term string")
    order = sorted((d for d in sets if sets[d] & seed), key=lambda d: (-round(len(sets[d] & seed) / len(sets[d]), 12), -len(sets[d] & seed), d))
    union, best, want = set(), -1, set()
    for d in order:
        union |= sets[d]
        f = round(2 * len(union & seed) / (len(union) + len(seed)), 9)
        if f > best:
            best, want = f, set(union)
    assert {x.term for x in seeded.enhance(domains, seeds).collect()} == want
    order = sorted((d for d in sets if sets[d] & seed and not sets[d] <= seed), key=lambda d: (-round(2 * len(sets[d] & seed) / (len(sets[d]) + len(seed)), 12), -len(sets[d] & seed), d))
    covered, kept = set(), []
    for k, d in enumerate(order):
        if k == 0 or (sets[d] & seed) - covered:
            kept.append(d)
        covered |= sets[d] & seed
    assert {x.term for x in seeded.bootstrap(domains, seeds).collect()} == set().union(*(sets[d] for d in kept))


def test_seeds_by_class_are_the_seeds_by_term(spark):
    """Counted seeds are the sampled ones, and what they become is the same, without opening a class."""
    r = random.Random(12)
    gtds = spark.createDataFrame([("d", f"t{i}") for i in range(90)] + [("e", f"t{i}") for i in range(80, 105)], "gtd string, term string")
    eq_terms = spark.createDataFrame([(i % 13, f"t{i}") for i in range(100)], "eq_id bigint, term string")
    made = workloads.sample_seeds(gtds, (1, 10, 50, 90), (5, 200), 3)
    counts = workloads.seed_counts(gtds, eq_terms, (1, 10, 50, 90), (5, 200), 3)
    want = workloads.in_classes(made, eq_terms, ["gtd", "amount", "trial", "seed_id"])
    assert sorted(map(tuple, counts.select(want.columns).fillna(-1).collect())) == sorted(map(tuple, want.fillna(-1).collect()))
    held = [(d, c) for d in range(9) for c in r.sample(range(13), r.randrange(1, 5))]
    size = {c: sum(i % 13 == c for i in range(100)) for c in range(13)}
    by_class = spark.createDataFrame([(d, c, size[c]) for d, c in held], "domain_id bigint, term bigint, n bigint")
    by_term = spark.createDataFrame([(d, f"t{i}") for d, c in held for i in range(100) if i % 13 == c], "domain_id bigint, term string")
    for method in (seeded.enhance, seeded.enhance_small, seeded.bootstrap):
        opened = method(by_class, counts).join(eq_terms.withColumnsRenamed({"term": "t", "eq_id": "term"}), "term").select("seed_id", "t")
        assert sorted(map(tuple, opened.collect())) == sorted(map(tuple, method(by_term, made).select("seed_id", "term").collect()))


def test_local_sets_carry_no_names(spark):
    """Domains are numbered in the order of their joined terms; rows hold numbers only, whatever the size of the domains."""
    from coldom import queries

    run = discover(corpus.toy(spark))
    sets = queries.local_sets(run)
    assert set(dict(sets.dtypes).values()) == {"bigint"}
    terms = {}
    for row in sets.join(run.eq_terms.withColumnRenamed("term", "t"), F.col("term") == F.col("eq_id")).collect():
        terms.setdefault(row.domain_id, []).append(row.t)
    names = ["|".join(sorted(terms[k])) for k in sorted(terms)]
    assert names == sorted(queries.keyed_by_terms(run.local_terms()).select("domain_id").distinct().toPandas()["domain_id"])


def test_overlaps_of_copies_lose_no_link(spark):
    """Columns of equal content cost a row each; opened through their owners they give every pair."""
    r = random.Random(2)
    contents = [frozenset(r.sample("abcdefgh", 4)) for _ in range(6)]
    columns = {f"c{i:02d}": contents[i % 6] for i in range(60)}
    run = discover(spark.createDataFrame([(c, t) for c, s in columns.items() for t in s], "column_id string, term string"))
    got = baselines.overlaps_with_copies(run.members, run.column_owners).collect()
    assert len(got) <= 60 + 15
    owner = {row.column_id: row.owner for row in run.column_owners.collect()}
    linked = {(row.a, row.b): (row.inter, row.uni) for row in got}
    for a in columns:
        for b in columns:
            if a < b and 2 * len(columns[a] & columns[b]) >= len(columns[a] | columns[b]):
                x, y = sorted((owner[a], owner[b]))
                assert x == y or linked[x, y] == (len(columns[a] & columns[b]), len(columns[a] | columns[b]))
        assert owner[a] == a or linked[owner[a], a] == (4, 4)


def test_exact_medians_without_a_map_of_values(spark):
    import statistics

    r = random.Random(3)
    rows = [(k, round(r.uniform(-5, 5), 2)) for k in ("a", "b", None) for _ in range(201 if k else 400)] + [("one", 7.5), ("two", 1.0), ("two", 900.0), ("none", None)]
    got = {x.g: x.median for x in relational.exact_medians(spark.createDataFrame(rows, "g string, v double"), "g", "v").collect()}
    want = {k: statistics.median(v for g, v in rows if g == k) for k in ("a", "b", None, "one", "two")}
    assert got == pytest.approx(want)


def test_seed_growth_finds_a_clique(spark):
    names = [f"a{i}" for i in range(6)] + [f"b{i}" for i in range(6)]
    pairs = [(i, j, 0.8 if names[i][0] == names[j][0] else 0.05) for i in range(12) for j in range(i + 1, 12)]
    scored = spark.createDataFrame(pairs, "a bigint, b bigint, sim double")
    eqs = spark.createDataFrame([(i, 2 if i == 3 else 1) for i in range(12)], "eq_id bigint, n_terms bigint")
    terms = spark.createDataFrame([*((i, names[i]) for i in range(12)), (3, "a3 too")], "eq_id bigint, term string")
    seeds = spark.createDataFrame([("s", "a0"), ("s", "a1"), ("s", "unknown"), ("t", "b2")], "seed_id string, term string")
    got = {}
    for r in baselines.seed_growth(scored, eqs, terms, seeds).collect():
        got.setdefault(r.seed_id, set()).add(r.term)
    assert got["s"] == {n for n in names if n[0] == "a"} | {"a3 too"} and got["t"] == {n for n in names if n[0] == "b"}


def test_large_columns_go_to_contraction(spark):
    r = random.Random(4)
    edges = spark.createDataFrame([(f"c{k}", r.randrange(30), r.randrange(30)) for k in range(4) for _ in range(8 + 40 * (k == 0))], "column_id string, src bigint, dst bigint").where("src <> dst")
    as_rows = lambda df: sorted(map(tuple, df.select("column_id", "node", "component").collect()))
    assert as_rows(domains.labelled(edges, "grouped", limit=10)) == as_rows(domains.labelled(edges, "grouped")) == as_rows(domains.labelled(edges, "contraction"))


def test_exhausted_columns_may_go_back(spark):
    run = discover(corpus.toy(spark), Params(decay=0.2, on_exhausted="original"))
    grown = run.with_params(on_exhausted="expanded")
    one, other = ({(r.column_id, r.eq_id) for r in x.expanded.collect()} for x in (run, grown))
    assert {(r.column_id, r.eq_id) for r in run.members.collect()} <= one <= other


def test_resume_from_a_stage_store(spark, tmp_path):
    cells = corpus.toy(spark)
    first = discover(cells, store=sinks.StageStore(spark, f"{tmp_path}/s"))
    strong = sorted(r.terms for r in described(first).collect())
    again = sinks.StageStore(spark, f"{tmp_path}/s")
    assert sorted(r.terms for r in described(discover(cells, store=again)).collect()) == strong and again.computed == []


def test_variants_are_the_sparsified_corpora(spark):
    r = random.Random(6)
    cells = spark.createDataFrame(sorted({(f"c{r.randrange(6)}", f"g{r.randrange(8)}") for _ in range(40)}) + [("c0", "z")], "column_id string, term string")
    gtd = spark.createDataFrame([("d", f"g{i}") for i in range(8)], "gtd string, term string")
    got = sorted(map(tuple, workloads.sparsified_variants(cells, gtd, (0, 30), 2).where("variant = 'd/30/2'").select("column_id", "term").collect()))
    assert got == sorted((f"d/30/2|{c}", f"d/30/2|{t}") for c, t in workloads.sparsify(cells, gtd, 0.3, 2).collect())


def test_sparsify_counts(spark):
    cells = spark.createDataFrame([("x", f"g{i}") for i in range(5)] + [("x", "z")], "column_id string, term string")
    gtd = spark.createDataFrame([(f"g{i}",) for i in range(5)], "term string")
    assert workloads.sparsify(cells, gtd, 0.4).count() == 4


def test_corpus_edge_cases(spark):
    raw = spark.createDataFrame([("a", None), ("a", ""), ("b", "x"), ("b", "x"), ("n", "1"), ("n", "2.5"), ("n", "y")], "column_id string, term string")
    cells = corpus.distinct_cells(raw)
    assert sorted(map(tuple, cells.collect())) == [("b", "x"), ("n", "1"), ("n", "2.5"), ("n", "y")]
    assert {r.column_id for r in corpus.text_columns(cells).collect()} == {"b"}


def test_sources_and_sinks(spark, sf, tmp_path):
    nation = readers.table(spark, sf, "nation")
    for fmt in ("csv", "json", "orc", "parquet"):
        options = {"header": True} if fmt == "csv" else {}
        sinks.write(nation, f"{tmp_path}/{fmt}", fmt, **options)
        assert readers.read(spark, f"{tmp_path}/{fmt}", fmt).count() == nation.count()
    crawled = readers.crawl({"nation": nation, "region": readers.table(spark, sf, "region")})
    assert {r.column_id for r in crawled.select("column_id").distinct().collect()} == {"nation.n_name", "region.r_name"}
    store = sinks.StageStore(spark, f"{tmp_path}/stages")
    for _ in range(2):
        assert store.get("n", {"a": 1}, lambda: nation).count() == nation.count()
    assert store.computed == ["n"]


def test_corpus_source_and_aggregate(spark, sf):
    spark.dataSource.register(aggregates.CorpusSource)
    got = spark.read.format("coldom.corpus").option("path", sf).load().where("column_id IN ('nation.n_name', 'region.r_name')").distinct()
    want = readers.crawl({n: readers.table(spark, sf, n).select(f"{n[0]}_name") for n in ("nation", "region")}).distinct()
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    rows = spark.createDataFrame([("a", 0.9), ("a", 0.5), ("a", 0.4), ("b", None), ("c", 0.2)], "k string, v double")
    assert {r.k: r.n for r in rows.groupBy("k").agg(aggregates.steepest_cut("v").alias("n")).collect()} == {"a": 1, "b": 0, "c": 1}


def test_table_functions_for_seeds(spark):
    table_functions.register(spark)
    rows = spark.createDataFrame([("s", "d1", "x", True), ("s", "d1", "y", False), ("s", "d2", "x", True), ("s", "d2", "z", True), ("s", "d3", "q", False)], "seed_id string, dom string, term string, in_seed boolean")
    got = spark.sql("SELECT seed_id, term FROM seed_enhance(TABLE({t}) PARTITION BY seed_id)", t=rows)
    assert sorted(map(tuple, got.collect())) == [("s", "x"), ("s", "z")]
    mean = sql_functions.user_similarity(lambda inter, na, nb, n: inter / (na + nb))
    row = spark.createDataFrame([(2.0, 4.0, 4.0)], "i double, a double, b double").select(mean(F.col("i"), F.col("a"), F.col("b"), F.lit(None).cast("double")).alias("s")).first()
    assert row.s == 0.25


def test_html_terms(spark):
    page = spark.createDataFrame([(1, "https://www.x.org/a", "<ul><li><a href='/'>Home</a></li></ul>")], "page_id bigint, url string, html string")
    assert {tuple(r) for r in readers.html_terms(page).collect()} == {("web.nav/1", "Home"), ("web.host/org", "www.x.org")}


def as_set(df: pd.DataFrame):
    return sorted(map(tuple, df[sorted(df.columns)].astype(str).to_numpy().tolist()))


@pytest.mark.parametrize("name", ["equivalence_classes", "cooccurrence_pairs", "signature_blocks", "robust_column_local", "strong_domains_local", "best_cluster", "seed_growth", "bridge_case", "stream_columns", "web_stats"])
def test_oracles_on_the_smallest_tables(spark, sf, name):
    import os

    from coldom.queries import ORACLES, QUERIES

    con = duckdb.connect()
    for f in os.listdir(sf):
        con.sql(f"create view {f.split('.')[0]} as select * from '{sf}/{f}'")
    assert as_set(QUERIES[name](spark, sf).toPandas()) == as_set(con.sql(ORACLES[name]).df())
