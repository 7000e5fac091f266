"""Column corpora: tables melted into distinct ``(column_id, term)`` cells.

A column is a slice of one attribute. The same specification makes the
DataFrame plan and the SQL text that the oracles use.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coldom.sources.readers import table


@dataclass(frozen=True)
class Spec:
    """One family of columns: joined tables, slice and term expressions valid in Spark SQL and DuckDB."""

    family: str
    tables: tuple[str, ...]
    by: str
    term: str
    where: str = "1 = 1"
    on: tuple[str, ...] = ()


_NATION = ("c_nationkey = n_nationkey",)
_SUPPLIED = ("s_nationkey = n_nationkey",)
_REGION = "n_regionkey = r_regionkey"
_WORD = "split_part(p_name, ' ', {})"

STAR: tuple[Spec, ...] = (
    Spec("region.name", ("region",), "'all'", "r_name"),
    Spec("nation.by_region", ("nation",), "n_regionkey", "n_name"),
    Spec("cust.nation_slice", ("customer", "nation"), "c_custkey % 60", "n_name", on=_NATION),
    Spec("supp.nation_slice", ("supplier", "nation"), "s_suppkey % 8", "n_name", on=_SUPPLIED),
    Spec("supp.place_mixed", ("supplier", "nation"), "s_suppkey % 8", "n_name", on=_SUPPLIED),
    Spec("supp.place_mixed", ("supplier", "nation", "region"), "s_suppkey % 8", "r_name", on=(*_SUPPLIED, _REGION)),
    Spec("cust.region_slice", ("customer", "nation", "region"), "c_custkey % 300", "r_name", on=(*_NATION, _REGION)),
    Spec("cust.segment", ("customer",), "c_nationkey", "c_mktsegment"),
    Spec("cust.name", ("customer",), "c_nationkey", "c_name"),
    Spec("part.brand", ("part",), "p_size", "p_brand"),
    Spec("part.type", ("part",), "p_brand", "p_type"),
    Spec("part.adj", ("part",), "p_brand", _WORD.format(1)),
    Spec("part.noun", ("part",), "p_brand", _WORD.format(2)),
    Spec("part.words", ("part",), "p_size", _WORD.format(1)),
    Spec("part.words", ("part",), "p_size", _WORD.format(2)),
    Spec("orders.status", ("orders",), "year(o_orderdate)", "o_orderstatus"),
    Spec("orders.prio", ("orders",), "year(o_orderdate)", "o_orderpriority"),
    Spec("li.flag", ("lineitem",), "year(l_shipdate)", "l_returnflag"),
    Spec("li.status", ("lineitem",), "year(l_shipdate)", "l_linestatus"),
    Spec("events.type", ("events",), "user_id", "event_type"),
    Spec("docs.lang", ("documents",), "source", "lang"),
    Spec("docs.source", ("documents",), "lang", "source"),
    Spec("conv.role", ("conversations",), "turn", "role"),
)

SLICES = {
    "reference": ("region.name", "nation.by_region", "cust.nation_slice", "supp.nation_slice", "supp.place_mixed", "cust.region_slice", "cust.segment", "cust.name"),
    "trade": ("part.brand", "part.type", "part.adj", "part.noun", "part.words", "orders.status", "orders.prio", "li.flag", "li.status"),
    "activity": ("events.type", "docs.lang", "docs.source", "conv.role"),
}

#: Known dimensions: the terms of a domain are the values of an attribute.
TRUTH: tuple[tuple[str, str, str], ...] = (
    ("region", "region", "r_name"),
    ("nation", "nation", "n_name"),
    ("segment", "customer", "c_mktsegment"),
    ("customer", "customer", "c_name"),
    ("brand", "part", "p_brand"),
    ("type", "part", "p_type"),
    ("adjective", "part", _WORD.format(1)),
    ("noun", "part", _WORD.format(2)),
    ("priority", "orders", "o_orderpriority"),
    ("order_status", "orders", "o_orderstatus"),
    ("return_flag", "lineitem", "l_returnflag"),
    ("event", "events", "event_type"),
    ("lang", "documents", "lang"),
    ("source", "documents", "source"),
    ("role", "conversations", "role"),
)

#: Words: everything between characters that are no letters of the four languages.
WORD_BREAK = "[^a-zäöüßàâçéèêëîïôùûœæáíóúñ]+"


def distinct_cells(raw: DataFrame) -> DataFrame:
    """Null and empty terms dropped, duplicates removed."""
    return raw.where(F.col("term").isNotNull() & (F.col("term") != "")).select("column_id", "term").distinct()


def build(spark: SparkSession, sf_dir: str, specs: tuple[Spec, ...] = STAR) -> DataFrame:
    """Cells of a family list; only the attributes named are scanned."""
    raw = None
    for s in specs:
        df = table(spark, sf_dir, s.tables[0])
        for other, on in zip(s.tables[1:], s.on):
            df = df.join(table(spark, sf_dir, other), F.expr(on))
        part = df.where(s.where).select(F.concat(F.lit(f"{s.family}/"), F.expr(s.by).cast("string")).alias("column_id"), F.upper(F.trim(F.expr(s.term))).alias("term"))
        raw = part if raw is None else raw.unionByName(part)
    return distinct_cells(raw)


def families(name: str) -> tuple[Spec, ...]:
    return tuple(s for s in STAR if name == "star" or s.family in SLICES[name])


def truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``gtd, term`` of the known domains."""
    out = None
    for name, source, term in TRUTH:
        part = table(spark, sf_dir, source).select(F.lit(name).alias("gtd"), F.upper(F.trim(F.expr(term))).alias("term"))
        out = part if out is None else out.unionByName(part)
    return out.where("term is not null and term <> ''").distinct()


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of documents, a column for each language and source."""
    docs = table(spark, sf_dir, "documents")
    term = F.explode(F.array_distinct(F.split(F.lower("text"), WORD_BREAK)))
    return distinct_cells(docs.select(F.concat_ws("/", F.lit("words"), "lang", "source").alias("column_id"), term.alias("term")))


def dialog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of conversations, a column for each role and turn."""
    turns = table(spark, sf_dir, "conversations")
    term = F.explode(F.array_distinct(F.split(F.lower("text"), WORD_BREAK)))
    return distinct_cells(turns.select(F.concat_ws("/", F.lit("dialog"), "role", F.col("turn").cast("string")).alias("column_id"), term.alias("term")))


def web(spark: SparkSession, sf_dir: str) -> DataFrame:
    from coldom.sources.readers import html_terms

    return distinct_cells(html_terms(table(spark, sf_dir, "pages")).select("column_id", F.upper(F.trim("term")).alias("term")))


def dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct words of the benchmark items."""
    return table(spark, sf_dir, "benchmark").select(F.explode(F.split(F.lower("text"), WORD_BREAK)).alias("term")).where("term <> ''").distinct()


def columns_meta(cells: DataFrame) -> DataFrame:
    """``column_id, family, slice, n_terms, text_share``; text is what no number can be read from."""
    return cells.groupBy("column_id").agg(
        F.count("*").alias("n_terms"), F.avg(F.expr("try_cast(term AS double) IS NULL").cast("int")).alias("text_share")
    ).select("column_id", F.split_part("column_id", F.lit("/"), F.lit(1)).alias("family"), F.split_part("column_id", F.lit("/"), F.lit(2)).alias("slice"), "n_terms", "text_share")


def text_columns(cells: DataFrame, min_share: float = 0.5) -> DataFrame:
    """Cells of the columns with more than ``min_share`` of their distinct terms being text."""
    return cells.join(columns_meta(cells).where(F.col("text_share") > min_share), "column_id", "left_semi")


def toy(spark: SparkSession, mixed: bool = False) -> DataFrame:
    """The worked example: ethnicity, colour, vehicle columns around one ambiguous term."""
    columns = {
        "BLACK": "e1 e2 e3 e4 mk vv vt", "WHITE": "e1 e2 e3 e4 vv mk col", "ASIAN": "e1 e2 e3 e4", "HISPANIC": "e1 e2 e3 e4", "GRAY": "vt vv mk", "N/A": "vv oth",
    } | dict.fromkeys(("BLUE", "BROWN", "GREEN", "RED"), "col vt vv mk") | dict.fromkeys(("BEIGE", "KHAKI"), "vt vv") | {"PINK": "vt vv col"} | dict.fromkeys(("GOLD", "MAROON", "OLIVE", "ORANGE", "YELLOW"), "vv col")
    columns |= {f"MAKE{i:02d}": "e4" if mixed and i % 2 else "mk" for i in range(98)}
    rows = [(c, t) for t, cs in columns.items() for c in cs.split()]
    rows += [("oth", "OTHER"), *((f"r{k}", t) for k in range(4) for t in ("NORTH", "SOUTH", "EAST", "WEST", "CENTRE") if (len(t) + k) % 4)]
    return spark.createDataFrame(rows, "column_id string, term string")
