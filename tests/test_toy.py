"""The worked example, with literal expectations."""

import pytest
from pyspark.sql import functions as F

from coldom import queries
from coldom.operators import domains, equivalence, expansion, pruning, signatures
from coldom.plans.discovery import Params, discover
from coldom.sources import corpus


@pytest.fixture(scope="module")
def run(spark):
    return discover(corpus.toy(spark))


def named(run, df, **cols):
    for old, new in cols.items():
        df = df.join(run.eq_terms.select(F.col("eq_id").alias(old), F.col("term").alias(new)), old)
    return df


def test_signature_of_black(run):
    black = run.eqs.where("rep = 'BLACK'").select("eq_id")
    sig = named(run, run.signatures.join(black, "eq_id"), nbr_id="nbr")
    rows = sig.select("nbr", F.round("sim", 4).alias("sim")).collect()
    assert len(rows) == 115
    assert sorted({r.sim for r in rows}, reverse=True) == [0.75, 0.5714, 0.4286, 0.375, 0.2857, 0.25, 0.1429, 0.125]


def test_blocks_of_black(run):
    black = run.eqs.where("rep = 'BLACK'").select("eq_id")
    stats = signatures.block_stats(run.signatures).join(black, "eq_id").orderBy("block_no").collect()
    assert [r.w for r in stats] == [1, 2, 8, 98, 6]


def kept_terms(run, kept, rep):
    eq = run.eqs.where(F.col("rep") == rep).select("eq_id")
    return {r.nbr for r in named(run, kept.join(eq, "eq_id").select("nbr_id"), nbr_id="nbr").collect()}


def test_first_block(run):
    kept = pruning.robust(run.blocks, "first_block")
    assert kept_terms(run, kept, "BLACK") == {"WHITE"}
    assert kept_terms(run, kept, "WHITE") == {"BLACK", "ASIAN", "HISPANIC"}
    assert kept_terms(run, kept, "ASIAN") == {"ASIAN", "HISPANIC"}  # the class names itself


def test_before_noise(run):
    kept = pruning.robust(run.blocks, "before_noise")
    assert len(kept_terms(run, kept, "BLACK")) == 11


def test_column_local(run):
    kept = pruning.robust(run.blocks, "before_noise")
    local = pruning.robust_local(kept, run.eq_columns)
    assert kept_terms(run, local.where("column_id = 'e1'"), "BLACK") == {"WHITE", "ASIAN", "HISPANIC"}
    rel = {r.block_no: r.rel for r in pruning.relevance(kept, run.eq_columns).join(run.eqs.where("rep = 'BLACK'"), "eq_id").where("column_id = 'e1'").collect()}
    assert rel == {1: 1.0, 2: 1.0}


def test_colours_are_one_class(run):
    assert {r.term for r in run.eq_terms.where("rep = 'BLUE'").collect()} == {"BLUE", "BROWN", "GREEN", "RED"}
    assert run.eqs.where("rep = 'BLUE'").first().n_cols == 4


def test_black_and_white_in_two_domains(run):
    sets = {}
    for r in run.with_params(pruning="column_local").in_terms(run.local, ["column_id", "local_id"]).collect():
        sets.setdefault((r.column_id, r.local_id), set()).add(r.term)
    assert any({"BLACK", "WHITE", "ASIAN", "HISPANIC"} == s for s in sets.values())
    assert any({"BLACK", "RED"} <= s for s in sets.values())


def test_support_limits_are_strict(spark):
    eqs = spark.createDataFrame([(i, f"t{i}", 1, 1) for i in range(1, 7)], "eq_id bigint, rep string, n_terms bigint, n_cols bigint")
    members = spark.createDataFrame([("c", i, 1) for i in range(1, 5)], "column_id string, eq_id bigint, n_terms bigint")

    class Named:
        def __init__(self, pairs):
            self.pairs = pairs

        def of(self, m):
            p = spark.createDataFrame(self.pairs, "eq_id bigint, nbr_id bigint")
            return m.select("column_id", "eq_id").join(p, "eq_id")

    one = expansion.expand(members, eqs, Named([(1, 5)]))
    two = expansion.expand(members, eqs, Named([(1, 5), (2, 5)]))
    assert one.count() == 4  # exactly a quarter is not enough
    assert two.count() == 5


def test_rounds_are_five_at_most(spark):
    assert expansion.exact(0.25) - 5 * expansion.exact(0.05) == 0


def test_arguments(run):
    with pytest.raises(ValueError):
        domains.strong_domains(run.local, None, 0.1, 0.1)
    with pytest.raises(ValueError):
        pruning.robust(run.blocks, "nothing")


def test_domain_in_one_column_is_not_strong(spark):
    local = spark.createDataFrame([("a", 1, 1, 2, True), ("a", 1, 2, 1, True)], "column_id string, local_id bigint, eq_id bigint, n_terms bigint, is_original boolean")
    strong, members = domains.strong_domains(local)
    assert strong.count() == 0 and members.count() == 2


def test_similarity_of_exactly_half_is_no_support(spark):
    rows = [("a", 1, e, 1, True) for e in (1, 2, 3)] + [("b", 1, e, 1, True) for e in (2, 3, 4)]
    local = spark.createDataFrame(rows, "column_id string, local_id bigint, eq_id bigint, n_terms bigint, is_original boolean")
    sup = domains.supports(*domains.contents(local), None, {"half": 0.5, "less": 0.49})
    assert {(r.half, r.less) for r in sup.collect()} == {(0, 1)}


def test_identity_classes_give_the_same_domains(run, spark):
    def sets(d):
        return {r.terms for r in d.domain_terms().groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("term"))).alias("terms")).collect()}

    assert sets(run) == sets(discover(corpus.toy(spark), Params(classes="identity")))


@pytest.mark.parametrize("parts", [2, 3])
def test_representatives_stand_for_single_terms(spark, monkeypatch, parts):
    """Columns with many copies of a term: up to so many representatives, every term a member, the same local domains as term by term."""
    monkeypatch.setattr(equivalence, "PARTS", parts)
    named = [(f"n{c}", f"name {c} {k}") for c in range(3) for k in range(20)]
    cells = corpus.toy(spark).unionByName(spark.createDataFrame(named, "column_id string, term string"))
    by_term, by_part = (discover(cells, Params(classes=m)) for m in ("identity", "parts"))
    assert by_part.eq_terms.count() == by_term.eq_terms.count() == by_part.eqs.agg(F.sum("n_terms")).first()[0]
    sizes = by_part.eqs.where("rep like 'name%'").groupBy(F.substring("rep", 6, 1)).count().collect()
    assert len(sizes) == 3 and all(1 <= r["count"] <= parts for r in sizes)
    listed = lambda rows: sorted(r.t for r in rows.groupBy("domain_id").agg(F.concat_ws("|", F.sort_array(F.collect_list("term"))).alias("t")).collect())
    assert listed(by_term.local_terms()) == listed(by_part.local_terms())
    assert listed(by_term.domain_terms()) == listed(by_part.domain_terms())


def test_single_terms_are_compared_one_by_one(spark, monkeypatch):
    """The run on single terms of ``eq_vs_term_equality`` has no representatives, however many terms share their columns."""
    rows = [(f"a{k}", f"X{i}") for k in range(3) for i in range(equivalence.PARTS + 8)] + [(f"b{k}", f"Y{i}") for k in range(4) for i in range(6) if i != k]
    runs, real = [], queries.discover
    monkeypatch.setattr(queries.corpus, "build", lambda *_: spark.createDataFrame(rows, "column_id string, term string"))
    monkeypatch.setattr(queries, "discover", lambda *a: runs.append(real(*a)) or runs[-1])
    found = queries.eq_vs_term(spark, "").collect()
    assert found and all(r.by_class and r.by_term for r in found)
    assert runs[1].eqs.count() == runs[1].eqs.where("n_terms = 1").count() == len({t for _, t in rows})
