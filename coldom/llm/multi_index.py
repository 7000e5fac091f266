"""Approximate nearest neighbours by inner product over an inverted multi-index.

Both halves of the vectors are quantised by k-means of their own, fitted on a
bounded sample (``max_fit`` rows, documented); every vector is filed under its
pair of centroids. A query walks the pairs by falling sum of its inner products
with the two centroids, over a heap, until the cells passed hold at least
``share`` of all vectors (and ``least`` of them); entries of these cells are
reranked by the true inner product.

The centroids of a half grow with the square root of the number of vectors (up to ``MOST``), so cells stay
small. The share is measured unless it is given: ``probes`` vectors are searched exactly in one pass over all, and the walk must
have met ``recall`` of their true neighbours. Vectors without structure need a
large share whatever the index; the measured one is logged.

Cells are packed into parts of about ``part_rows`` vectors and large cells are
split over several, so one value shared by many rows fills no single task. A
query is sent once to each part where it has cells, in blocks of bounded size.

Vectors that are null, empty, zero, of another length than the smallest-id valid
vector's, or hold null or non-finite components take no part. Ties go to the
smaller id; repeated vectors are all entries. A table without valid vectors
gives an empty result, fewer than ``k`` candidates are all returned.
"""

from __future__ import annotations

import heapq
import logging
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coldom.plans.durable import stored

log = logging.getLogger(__name__)

QUERY_BLOCK = 1 << 15
MOST = 512  # centroids of a half: cells are their square, and a table of cells is sent to every task


def valid(rows: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """``vec_id, v ARRAY<DOUBLE>`` of the rows that take part."""
    v = F.col(vec_col).cast("array<double>")
    fine = F.col("vec_id").isNotNull() & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    kept = rows.select(F.col(id_col).alias("vec_id"), v.alias("v")).where(fine)
    first = kept.agg(F.min(F.struct("vec_id", F.size("v").alias("n"))).alias("m")).select("m.n").first()
    return kept.where(F.size("v") == (first[0] if first and first[0] else 0))


def k_means(x: np.ndarray, k: int, rounds: int = 12, seed: int = 11) -> np.ndarray:
    """Lloyd's rounds from distinct random rows; a centroid without rows stays."""
    distinct = np.unique(x, axis=0)
    centres = distinct[np.random.default_rng(seed).permutation(len(distinct))[:k]]
    for _ in range(rounds):
        at = nearest(x, centres)
        for c in range(len(centres)):
            if (own := at == c).any():
                centres[c] = x[own].mean(0)
    return centres


def nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return ((centres**2).sum(1) - 2 * x @ centres.T).argmin(1)


def walk(left: np.ndarray, right: np.ndarray, sizes: np.ndarray, wanted: int) -> list[int]:
    """Cells by falling ``left[i] + right[j]`` until they hold ``wanted`` entries."""
    a, b = np.argsort(-left, kind="stable"), np.argsort(-right, kind="stable")
    la, lb, ia, ib, per = left[a].tolist(), right[b].tolist(), a.tolist(), b.tolist(), len(right)
    heap, met, found, out = [(-(la[0] + lb[0]), 0, 0)], {(0, 0)}, 0, []
    while heap and found < wanted:
        _, i, j = heapq.heappop(heap)
        cell = ia[i] * per + ib[j]
        if n := int(sizes[cell]):
            out.append(cell)
            found += n
        for p, q in ((i + 1, j), (i, j + 1)):
            if p < len(la) and q < len(lb) and (p, q) not in met:
                met.add((p, q))
                heapq.heappush(heap, (-(la[p] + lb[q]), p, q))
    return out


def best(q: np.ndarray, v: np.ndarray, ids: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The ``k`` best rows of ``v`` for one query, by product and then id, without the query's own row."""
    rough = v @ q
    rough[ids == own] = -np.inf
    n = min(k, int((ids != own).sum()))
    if not n:
        return np.zeros(0, np.int64), np.zeros(0)
    limit = -np.partition(-rough, n - 1)[n - 1]
    some = np.flatnonzero(rough >= limit - 1e-9 * max(1.0, abs(limit)))
    some = some[ids[some] != own]
    score = np.zeros(len(some))
    for d in range(len(q)):
        score += v[some, d] * q[d]
    order = np.lexsort((ids[some], -score))[:n]
    return ids[some][order], score[order]


def parts_of(sizes: np.ndarray, part_rows: int) -> tuple[np.ndarray, np.ndarray, int]:
    """First part and number of parts of each cell: small cells share a part, a large cell is split over its own."""
    first, spread, part, room = np.zeros(len(sizes), np.int64), np.ones(len(sizes), np.int64), 0, part_rows
    for c in np.argsort(-sizes, kind="stable").tolist():
        n = int(sizes[c])
        if n >= part_rows:
            spread[c] = -(-n // part_rows)
            first[c] = part
            part += int(spread[c])
            continue
        if n > room:
            part, room = part + 1, part_rows
        first[c] = part
        room -= n
    return first, spread, part + 1


def measured_share(filed: DataFrame, halves: tuple[np.ndarray, np.ndarray], sizes: np.ndarray, k: int, probes: int, recall: float) -> float:
    """The share of all entries that walks must pass to meet ``recall`` of the true ``k`` nearest of some vectors (those with the smallest hash of their id)."""
    some = filed.orderBy(F.xxhash64("vec_id"), "vec_id").limit(probes).select("vec_id", "v").collect()
    asked, half, n = np.array([r.v for r in some], float), halves[0].shape[1], int(sizes.sum())
    own = [r.vec_id for r in some]

    def near(batches):
        held: list[list[tuple[float, int]]] = [[] for _ in own]
        for b in batches:
            if not b.num_rows:
                continue
            v = b.column("v").flatten().to_numpy().reshape(b.num_rows, -1)
            score, cell, ids = asked @ v.T, b.column("cell").to_numpy(), b.column("vec_id").to_pylist()
            for q, i in enumerate(own):
                at = np.argsort(-score[q], kind="stable")[: k + 1].tolist()
                held[q] = sorted(held[q] + [(float(score[q, j]), int(cell[j])) for j in at if ids[j] != i], reverse=True)[:k]
        flat = [(q, s, c) for q, found in enumerate(held) for s, c in found]
        if flat:
            query, score, cell = zip(*flat)
            yield pa.RecordBatch.from_pydict({"q": pa.array(query, pa.int32()), "s": pa.array(score, pa.float64()), "cell": pa.array(cell, pa.int32())})

    rank = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("s"), "cell"))
    best_cells = filed.select("vec_id", "v", "cell").mapInArrow(near, "q int, s double, cell int").withColumn("r", rank).where(F.col("r") <= k).select("q", "cell").collect()  # probes x k rows
    needed: list[float] = []
    for q, vector in enumerate(asked):
        order = walk(halves[0] @ vector[:half], halves[1] @ vector[half:], sizes, n)
        passed = dict(zip(order, np.cumsum(sizes[order]).tolist()))
        needed += [passed[c] / n for i, c in best_cells if i == q]
    return float(np.quantile(needed, recall, method="higher")) if needed else 1.0


def search(rows: DataFrame, is_query, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", centroids: int | None = None, share: float | None = None, least: int = 2000, part_rows: int = 4096, max_fit: int = 20_000, probes: int = 128, recall: float = 0.96) -> DataFrame:
    """``query_id, rank, vec_id, score``: for each row where ``is_query`` holds its ``k`` nearest found."""
    spark = rows.sparkSession
    vectors = valid(rows, id_col, vec_col)
    kind = vectors.schema["vec_id"].dataType.simpleString()
    sample = np.array([r[0] for r in vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(max_fit).select("v").collect()], float)
    if not len(sample):
        return spark.createDataFrame([], f"query_id {kind}, rank int, vec_id {kind}, score double")
    half = sample.shape[1] // 2
    if centroids is None:
        centroids = int(np.clip(np.sqrt(vectors.count()) / 4, 8, MOST))
    halves = k_means(sample[:, :half], centroids), k_means(sample[:, half:], centroids)
    per = len(halves[1])

    def file(batches):
        for b in batches:
            x = np.array(b.column("v").to_pylist(), float).reshape(b.num_rows, -1)
            cell = nearest(x[:, :half], halves[0]) * per + nearest(x[:, half:], halves[1]) if b.num_rows else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("v"), pa.array(cell.astype(np.int32))], ["vec_id", "v", "cell"])

    filed = stored(vectors.mapInArrow(file, f"vec_id {kind}, v array<double>, cell int"), "multi-index")
    sizes = np.zeros(len(halves[0]) * per, np.int64)
    for cell, n in filed.groupBy("cell").count().collect():
        sizes[cell] = n
    first, spread, n_parts = parts_of(sizes, part_rows)
    if share is None:
        share = 1.0 if sizes.sum() <= least else measured_share(filed, halves, sizes, k, probes, recall)
        log.info("cells that hold %.3f of all vectors are reranked", share)
    wanted = max(least, int(np.ceil(share * sizes.sum())))
    query_rows = filed.where(is_query)
    blocks = max(1, -(-query_rows.count() // QUERY_BLOCK))

    def deal(batches):
        """The parts and cells that each query visits."""
        for b in batches:
            out = {"query_id": [], "v": [], "part": [], "cells": []}
            for i, v in zip(b.column("vec_id").to_pylist(), b.column("v").to_pylist()):
                q, by_part = np.array(v), {}
                for c in walk(halves[0] @ q[:half], halves[1] @ q[half:], sizes, wanted):
                    for p in range(first[c], first[c] + spread[c]):
                        by_part.setdefault(int(p), []).append(c)
                for p, cells in by_part.items():
                    for key, x in zip(out, (i, v, p, cells)):
                        out[key].append(x)
            yield pa.RecordBatch.from_arrays([pa.array(out["query_id"], b.schema.field("vec_id").type), pa.array(out["v"], pa.list_(pa.float64())), pa.array(out["part"], pa.int32()), pa.array(out["cells"], pa.list_(pa.int32()))], list(out))

    def place(batches):
        """The part of each entry."""
        for b in batches:
            cell, h = b.column("cell").to_numpy(), b.column("h").to_numpy()
            part = (first[cell] + np.mod(h, spread[cell])).astype(np.int32) if b.num_rows else np.zeros(0, np.int32)
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("v"), b.column("cell"), pa.array(part)], ["vec_id", "v", "cell", "part"])

    placed = filed.select("vec_id", "v", "cell", F.xxhash64("vec_id").alias("h")).mapInArrow(place, f"vec_id {kind}, v array<double>, cell int, part int")
    entries = placed.select("*", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    asked = query_rows.select("vec_id", "v").mapInArrow(deal, f"query_id {kind}, v array<double>, part int, cells array<int>")
    asked = asked.withColumn("block", F.pmod(F.xxhash64("query_id"), F.lit(blocks)).cast("int"))

    def rerank(own: pa.Table, asking: pa.Table) -> pa.Table:
        out = {"query_id": [], "vec_id": [], "score": []}
        if own.num_rows and asking.num_rows:
            ids, cell = own.column("vec_id").to_numpy(), own.column("cell").to_numpy()
            order = np.lexsort((ids, cell))
            v = own.column("v").combine_chunks().flatten().to_numpy().reshape(len(ids), -1)[order]
            ids, cell = ids[order], cell[order].tolist()
            span = {c: (cell.index(c), bisect_right(cell, c)) for c in set(cell)}
            for i, q, cells in zip(*(asking.column(c).to_pylist() for c in ("query_id", "v", "cells"))):
                at = np.concatenate([np.arange(*span[c]) for c in cells if c in span] or [np.zeros(0, np.int64)])
                found, score = best(np.array(q), v[at], ids[at], i, k)
                out["query_id"] += [i] * len(found)
                out["vec_id"] += found.tolist()
                out["score"] += score.tolist()
        key = own.schema.field("vec_id").type
        return pa.table({"query_id": pa.array(out["query_id"], key), "vec_id": pa.array(out["vec_id"], key), "score": pa.array(out["score"], pa.float64())})

    near = entries.groupBy("part", "block").cogroup(asked.groupBy("part", "block")).applyInArrow(rerank, f"query_id {kind}, vec_id {kind}, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return near.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
