"""Quality classifier: histogram gradient-boosted trees over document statistics.

The trees are fitted on the driver from at most ``max_train`` labelled rows (a
documented bound: those with the smallest hash of the id) and flattened into
arrays. One pass over the texts computes a row of statistics per document and
scores a batch of them by a vectorised walk through all trees at once.

Null and empty texts have all-zero statistics and are scored like the rest.
Labels that are null are left out; a document with several labels counts once
for each. Without labelled rows every score is 0.5. Repeated rows score alike.
Other columns of the input are not looked at.
"""

from __future__ import annotations

from collections import Counter
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.llm import trees
from coldom.llm.rows import filter_arrow, fold, id_text, map_arrow, matrix

_MARKS = b"!?.,;:|*#$%&_-=<>/\"'()[]{}@"


def _classes() -> np.ndarray:
    table = np.zeros((256, 7 + len(_MARKS)))
    table[65:91, 0] = table[97:123, 1] = table[48:58, 2] = table[128:, 3] = 1
    table[[9, 13, 32], 4] = table[10, 5] = table[:32, 6] = 1
    for k, b in enumerate(_MARKS):
        table[b, 7 + k] = 1
    return table


CLASSES = _classes()
FEATURES = CLASSES.shape[1] + 13


def statistics(text: str) -> np.ndarray:
    """Shares of byte classes, and what words and lines repeat."""
    out = np.zeros(FEATURES)
    raw = text.encode()
    if not raw:
        return out
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    share = counts / len(raw)
    k = CLASSES.shape[1]
    out[:k] = share @ CLASSES
    words, lines = text.split(), text.split("\n")
    n = max(1, len(words))
    seen = Counter(words)
    nonzero = share[share > 0]
    out[k:] = (
        np.log1p(len(raw)),
        np.log1p(len(words)),
        len(raw) / n,
        len(seen) / n,
        max(seen.values(), default=0) / n,
        sum(map(eq, words, words[1:])) / n,
        len(set(zip(words, words[1:]))) / n,
        len(set(lines)) / len(lines),
        len(raw) / len(lines),
        -(nonzero * np.log2(nonzero)).sum(),
        max(map(len, words), default=0),
        sum(1 for w in seen if not w[-1].isalnum()) / max(1, len(seen)),
        sum(1 for w in seen if w.isupper()) / max(1, len(seen)),
    )
    return out


def labelled_sample(docs: DataFrame, labels: DataFrame, max_train: int) -> pa.Table:
    """``y, x`` of at most ``max_train`` labelled documents (those with the smallest hash of their id); ``labels`` has doc_id, y.

    Labels are chosen by their ids alone, so only the chosen texts are moved.
    """
    own = labels.where("y is not null").join(docs.select("doc_id"), "doc_id", "left_semi")
    some = own.orderBy(F.xxhash64("doc_id"), "doc_id", "y").limit(max_train)
    rows = docs.join(F.broadcast(some), "doc_id").select("doc_id", "text", "y")  # at most max_train rows are broadcast

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            return {"doc_id": b.column("doc_id"), "y": b.column("y"), "x": pa.array([statistics(t) for t in b.column("text").to_pylist()], pa.list_(pa.float64()))}

        return batch

    kinds = {c: rows.schema[c].dataType.simpleString() for c in ("doc_id", "y")}
    known = map_arrow(rows, f"doc_id {kinds['doc_id']}, y {kinds['y']}, x array<double>", make)
    return known.orderBy(F.xxhash64("doc_id"), "doc_id", "y", "x").limit(max_train).select("y", "x").toArrow()


def fit(docs: DataFrame, labels: DataFrame, allowed, max_train: int) -> trees.Forest:
    """Trees for ``quality`` from ``docs`` (doc_id, text) and the labels where ``allowed`` holds."""
    rows = labelled_sample(docs, labels.where(allowed).select("doc_id", F.col("quality").cast("double").alias("y")), max_train)
    return trees.boost(matrix(rows.column("x")), rows.column("y").to_numpy())


def text_scores(model: trees.Forest, texts: list[str | None]) -> np.ndarray:
    x = np.array([statistics(t or "") for t in texts], float)
    return model.probability(x.reshape(len(texts), -1 if texts else 0))


def quality_scores(docs: DataFrame, labels: DataFrame, folds: int = 5, held: int = 0, threshold: float = 0.3, max_train: int = 20_000) -> DataFrame:
    """``doc_id, held_out, score, predicted``; labels come only from rows outside the held-out fold."""
    rows = id_text(docs)
    model = fit(rows, labels, fold("doc_id", folds) != held, max_train)

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            return {"doc_id": b.column("doc_id"), "score": text_scores(model, b.column("text").to_pylist())}

        return batch

    scored = map_arrow(rows, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double", make)
    return scored.select("doc_id", (fold("doc_id", folds) == held).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def accepted(docs: DataFrame, labels: DataFrame, folds: int = 5, held: int = 0, threshold: float = 0.3, max_train: int = 20_000, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose score reaches the threshold, each judged by itself; columns stay as they are, whatever their names."""
    model = fit(id_text(docs, text_col=text_col), labels, fold("doc_id", folds) != held, max_train)
    return filter_arrow(docs, lambda: lambda b: text_scores(model, b.column(text_col).to_pylist()) >= threshold)
