"""Mixing domains to target weights with soft membership.

A classifier fitted on a table of labelled documents gives each document a
posterior over domains. A document then counts for every domain with its tokens
times the posterior. Rates, one per document within ``[low, high]``, are found by
projected gradient descent with momentum on the squared relative misfit between
expected domain totals and targets.

A document's rate follows from its posterior and the steps so far, so documents
of about the same posterior move together: one distributed pass adds all of them
up into cells of a grid over the posteriors, whose number is bounded by the grid
and not by the data, and the first steps are taken on the cells' means. Then
passes over all documents give the exact totals, and further steps, until the
misfit is below ``close``. Misfits and targets that stay out of reach are logged.

The rate becomes copies: its whole part, and one more with the probability of
the rest, decided by a hash of the id. Without a budget the total is the largest
that every domain can fill at ``high``, but not below what ``low`` keeps of the
wanted domains anyway; a domain whose target weight is 0 is driven to ``low``.
Targets that the bounds put out of reach are approached, and the shares that
come out are logged.

Null and empty texts have no tokens and keep the rate that their posterior gives.
Repeated rows get equal rates. Without labelled rows posteriors are uniform. An
empty table gives an empty result. The labelled sample is at most ``max_train``
rows (documented bound); totals cover all documents.
"""

from __future__ import annotations

import logging
import math
from collections.abc import Callable, Iterator, Mapping

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.llm import trees
from coldom.llm.quality import CLASSES, labelled_sample, statistics
from coldom.llm.rows import fresh, id_text, map_arrow, matrix
from coldom.plans.durable import stored

log = logging.getLogger(__name__)

LOG_WORDS = CLASSES.shape[1] + 1  # place of log(1 + words) among the statistics
GRID, CELLS = 24, 50_000  # at most so many steps of a posterior between 0 and 1, and about so many cells
Step = tuple[np.ndarray, float]


def grid(d: int) -> int:
    """Steps of a posterior between 0 and 1: as many as keep the number of cells of ``d`` domains bounded."""
    return max(2, max(g for g in range(1, GRID + 1) if g == 1 or math.comb(g + d - 1, d - 1) <= CELLS))


class Membership:
    """Posteriors over domains from one model for each."""

    def __init__(self, models: list[trees.Forest]):
        self.models = models

    def of(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(tokens, posteriors) of texts; tokens are words."""
        x = np.array([statistics(t or "") for t in texts], float).reshape(len(texts), -1 if texts else 0)
        p = np.stack([m.probability(x) for m in self.models], axis=1)
        return np.rint(np.expm1(x[:, LOG_WORDS])).astype(np.int64), p / p.sum(1, keepdims=True)


def membership(docs: DataFrame, labelled: DataFrame, domains: list[str], max_train: int) -> Membership:
    """Fitted on ``docs`` (doc_id, text); ``labelled`` has ``doc_id, domain``."""
    rows = labelled_sample(docs, labelled.select("doc_id", F.col("domain").alias("y")).where(F.col("y").isin(domains)), max_train)
    x, y = matrix(rows.column("x")), np.array(rows.column("y").to_pylist(), object)
    return Membership([trees.boost(x, (y == d).astype(float), trees=30, depth=4) for d in domains])


def posteriors(docs: DataFrame, model: Membership) -> DataFrame:
    """``doc_id, n_tokens, p ARRAY<DOUBLE>`` of ``docs`` (doc_id, text), as a table."""

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            n, p = model.of(b.column("text").to_pylist())
            return {"doc_id": b.column("doc_id"), "n_tokens": n, "p": pa.array(list(p), pa.list_(pa.float64()))}

        return batch

    kind = docs.schema["doc_id"].dataType.simpleString()
    return stored(map_arrow(docs, f"doc_id {kind}, n_tokens bigint, p array<double>", make), "posteriors")


def rates(p: np.ndarray, steps: list[Step], low: float, high: float) -> tuple[np.ndarray, np.ndarray]:
    """(rates, where the next gradient is taken) of documents after the given steps; steps are (domain forces, momentum)."""
    rate = look = np.full(len(p), min(max(1.0, low), high))
    for force, momentum in steps:
        new = np.clip(look - p @ force, low, high)
        rate, look = new, new + momentum * (new - rate)
    return rate, look


def cells(table: DataFrame, d: int) -> tuple[np.ndarray, np.ndarray]:
    """(tokens, mean posteriors) of the grid cells that documents lie in; at most the grid's number of them reach the driver."""

    g = grid(d)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[bytes, np.ndarray] = {}
        for b in batches:
            if not b.num_rows:
                continue
            n = b.column("n_tokens").to_numpy().astype(float)
            p = b.column("p").flatten().to_numpy().reshape(-1, d)
            place, at = np.unique(np.rint(p * g).astype(np.int8), axis=0, return_inverse=True)
            sums = np.zeros((len(place), d + 1))
            np.add.at(sums, at.ravel(), np.concatenate([n[:, None], p * n[:, None]], axis=1))
            for key, s in zip(place, sums):
                held[key.tobytes()] = held.get(key.tobytes(), 0) + s
        if held:
            flat = np.stack(list(held.values()))
            yield pa.RecordBatch.from_pydict({"cell": pa.array(list(held), pa.binary())} | {f"s{i}": pa.array(flat[:, i]) for i in range(d + 1)})

    sums = [f"s{i}" for i in range(d + 1)]
    got = table.select("n_tokens", "p").mapInArrow(run, "cell binary, " + ", ".join(f"{s} double" for s in sums)).groupBy("cell").agg(*[F.sum(s).alias(s) for s in sums]).orderBy("cell").toArrow()
    flat = np.stack([got.column(s).to_numpy() for s in sums], axis=1).reshape(-1, d + 1)
    flat = flat[flat[:, 0] > 0]
    return flat[:, 0], flat[:, 1:] / flat[:, :1]


def exact_totals(table: DataFrame, d: int, steps: list[Step], low: float, high: float) -> np.ndarray:
    """Expected domain totals over all documents: at the rates, and where the next gradient is taken."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(2 * d)
        for b in batches:
            p = b.column("p").flatten().to_numpy().reshape(-1, d)
            n = b.column("n_tokens").to_numpy().astype(float)
            total += np.concatenate([(n * r) @ p for r in rates(p, steps, low, high)])
        yield pa.RecordBatch.from_pydict({"i": np.arange(2 * d, dtype=np.int32), "s": total})

    rows = table.select("n_tokens", "p").mapInArrow(run, "i int, s double").groupBy("i").agg(F.sum("s").alias("s")).collect()
    out = np.zeros(2 * d)
    for i, s in rows:
        out[i] = s
    return out.reshape(2, d)


def fit_rates(table: DataFrame, weights: np.ndarray, low: float, high: float, budget: float | None, rounds: int = 80, close: float = 1e-3) -> tuple[list[Step], np.ndarray, np.ndarray]:
    """Steps, targets and exact expected totals."""
    d = len(weights)
    tokens, p = cells(table, d)
    have = tokens @ p if len(tokens) else np.zeros(d)
    if not have.sum():
        return [], np.zeros(d), have
    wanted = weights > 0
    total = budget if budget is not None else max(float((have[wanted] * high / weights[wanted]).min()), low * float(have[wanted].sum()))
    target = weights * total
    scale = np.maximum(target, 0.05 * total)
    gram = (p * tokens[:, None]).T @ p / np.outer(scale, scale)
    step = 1 / np.linalg.eigvalsh(gram)[-1]
    t = 1.0

    def descend(totals: Callable[[list[Step]], np.ndarray], steps: list[Step], limit: int) -> np.ndarray:
        """Take steps until the misfit is small or hardly falls; the expected totals."""
        nonlocal t
        misfits: list[float] = []
        while True:
            expected, look = totals(steps)
            misfits.append(float(np.abs((expected - target) / scale).max()))
            stuck = len(misfits) > 20 and min(misfits[-10:]) > 0.999 * min(misfits[:-10])
            if misfits[-1] < close or stuck or len(misfits) > limit:
                return expected
            new = (1 + np.sqrt(1 + 4 * t * t)) / 2
            steps.append((step * (look - target) / scale**2, (t - 1) / new))
            t = new

    steps: list[Step] = []
    descend(lambda s: np.stack([(tokens * r) @ p for r in rates(p, s, low, high)]), steps, rounds)
    expected = descend(lambda s: exact_totals(table, d, s, low, high), steps, 4)
    misfit = float(np.abs((expected - target) / scale).max())
    if misfit >= close:
        log.warning("expected totals miss their targets by up to %.4f of them after %d steps", misfit, len(steps))
    return steps, target, expected


def checked(targets: Mapping[str, float]) -> tuple[list[str], np.ndarray]:
    if not targets or min(targets.values()) < 0 or not sum(targets.values()):
        raise ValueError("targets must be nonnegative weights, one at least above 0")
    domains = sorted(targets)
    weights = np.array([targets[k] for k in domains], float)
    return domains, weights / weights.sum()


def fitted(rows: DataFrame, labelled: DataFrame, targets: Mapping[str, float], low: float, high: float, budget: float | None, max_train: int) -> tuple[Membership, DataFrame, list[Step]]:
    """Model, posterior table and steps for ``rows`` (doc_id, text)."""
    domains, weights = checked(targets)
    model = membership(rows, labelled, domains, max_train)
    table = posteriors(rows, model)
    steps, _, expected = fit_rates(table, weights, low, high, budget)
    shares = expected / max(expected.sum(), 1e-9)
    if expected.any() and np.abs(shares - weights).max() > 0.01:
        log.warning("targets out of reach: %s", ", ".join(f"{d} {s:.3f} for {w:.3f}" for d, s, w in zip(domains, shares, weights)))
    return model, table, steps


def chance(doc_id):
    """A number in [0, 1) by hash of the id."""
    return F.pmod(F.xxhash64(F.lit("copies"), doc_id), F.lit(1 << 20)) / float(1 << 20)


def mixed(docs: DataFrame, labelled: DataFrame, targets: Mapping[str, float], low: float = 0.0, high: float = 4.0, budget: float | None = None, max_train: int = 20_000) -> DataFrame:
    """``doc_id, n_tokens, posterior, rate, copies`` for each row of ``docs``."""
    d = len(targets)
    _, table, steps = fitted(id_text(docs), labelled, targets, low, high, budget, max_train)

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            p = b.column("p").flatten().to_numpy().reshape(-1, d)
            return {"doc_id": b.column("doc_id"), "n_tokens": b.column("n_tokens"), "posterior": b.column("p"), "rate": np.round(rates(p, steps, low, high)[0], 6)}

        return batch

    kind = table.schema["doc_id"].dataType.simpleString()
    out = map_arrow(table, f"doc_id {kind}, n_tokens bigint, posterior array<double>, rate double", make)
    return out.withColumn("copies", (F.floor("rate") + (chance("doc_id") < F.col("rate") - F.floor("rate")).cast("bigint")).cast("int"))


def resampled(docs: DataFrame, labelled: DataFrame, targets: Mapping[str, float], low: float = 0.0, high: float = 1.0, max_train: int = 20_000) -> DataFrame:
    """The rows of ``docs``, each as many times as its copies.

    Every row has the rate of its own text, rows that share an id included; columns stay as they are,
    whatever their names. Posteriors are computed again in the last pass, so no text is shuffled.
    """
    model, _, steps = fitted(id_text(docs), labelled, targets, low, high, None, max_train)
    drawn = fresh(docs, "drawn")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                rate = np.round(rates(model.of(b.column("text").to_pylist())[1], steps, low, high)[0], 6)
                copies = np.floor(rate) + (b.column(drawn).to_numpy() < rate - np.floor(rate))
                yield b.take(pa.array(np.repeat(np.arange(b.num_rows), copies.astype(np.int64)))).drop_columns([drawn])

    return docs.withColumn(drawn, chance("doc_id")).mapInArrow(run, docs.schema)
