"""Scans: files of any format, catalogue tables, JDBC, directories of tables, HTML."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

DEFAULTS = {
    "csv": {"header": True, "inferSchema": True, "mode": "PERMISSIVE", "multiLine": True},
    "json": {"mode": "PERMISSIVE", "multiLine": False},
    "parquet": {}, "orc": {}, "text": {}, "jdbc": {},
}


def read(spark: SparkSession, path: str | None = None, format: str = "parquet", **options) -> DataFrame:
    """Any of Spark's formats with lenient defaults; ``format="table"`` reads the catalogue."""
    if format == "table":
        return spark.table(path)
    reader = spark.read.format(format).options(**(DEFAULTS.get(format, {}) | options))
    return reader.load(path) if path else reader.load()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_fields(df: DataFrame) -> list[str]:
    return [f.name for f in df.schema.fields if isinstance(f.dataType, StringType)]


def crawl(tables: dict[str, DataFrame]) -> DataFrame:
    """``column_id, term`` of every string column of every table; each table is read once."""
    parts = []
    for name, df in sorted(tables.items()):
        fields = text_fields(df)
        if fields:
            pairs = F.array(*[F.struct(F.lit(f"{name}.{c}").alias("column_id"), F.col(f"`{c}`").alias("term")) for c in fields])
            parts.append(df.select(F.explode(pairs).alias("c")).select("c.*"))
    if not parts:
        raise ValueError("no table has a string column")
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def html_terms(pages: DataFrame) -> DataFrame:
    """``column_id, term``: entries of navigation lists by page, hosts by top-level domain."""
    links = F.explode(F.regexp_extract_all("html", F.lit(r"<li>\s*<a[^>]*>([^<]+)</a>"), F.lit(1)))
    nav = pages.select(F.concat(F.lit("web.nav/"), F.col("page_id").cast("string")).alias("column_id"), links.alias("term"))
    host = F.try_parse_url("url", F.lit("HOST"))
    hosts = pages.select(F.concat(F.lit("web.host/"), F.regexp_extract(host, r"\.([a-z]+)$", 1)).alias("column_id"), host.alias("term"))
    return nav.unionByName(hosts)
