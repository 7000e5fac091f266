"""Table functions for SQL users."""

from __future__ import annotations

from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="eq STRING, block_no INT, nbr STRING, sim DOUBLE")
class SignatureBlocks:
    """``SELECT * FROM signature_blocks(TABLE(t) PARTITION BY eq ORDER BY sim DESC)`` with rows (eq, nbr, sim).

    Keeps one signature at a time; blocks come out when the signature ends.
    """

    def __init__(self):
        self.rows: list[tuple[str, str, float]] = []

    def eval(self, row: Row):
        self.rows.append((row["eq"], row["nbr"], row["sim"]))

    def terminate(self):
        from coldom.functions.sql_functions import literal_blocks

        numbers = literal_blocks([r[2] for r in self.rows])
        for (eq, nbr, sim), number in zip(self.rows, numbers):
            yield eq, number, nbr, sim


@udtf(returnType="seed_id STRING, term STRING")
class SeedEnhance:
    """``SELECT * FROM seed_enhance(TABLE(t) PARTITION BY seed_id)`` with rows (seed_id, dom, term, in_seed).

    Rows are the terms of every domain that meets the seed; the result is the best union of a prefix by precision.
    """

    def __init__(self):
        self.seed_id = None
        self.domains: dict[str, set[str]] = {}
        self.seed: set[str] = set()

    def eval(self, row: Row):
        self.seed_id = row["seed_id"]
        self.domains.setdefault(row["dom"], set()).add(row["term"])
        if row["in_seed"]:
            self.seed.add(row["term"])

    def terminate(self):
        order = sorted(self.domains.items(), key=lambda d: (-round(len(d[1] & self.seed) / len(d[1]), 12), -len(d[1] & self.seed), d[0]))
        union: set[str] = set()
        best, kept = -1.0, set()
        for _, terms in order:
            union |= terms
            f = round(2 * len(union & self.seed) / (len(union) + len(self.seed)), 9)
            if f > best:
                best, kept = f, set(union)
        for term in sorted(kept):
            yield self.seed_id, term


def register(spark: SparkSession) -> None:
    spark.udtf.register("signature_blocks", SignatureBlocks)
    spark.udtf.register("seed_enhance", SeedEnhance)
