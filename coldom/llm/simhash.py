"""SimHash near-duplicates through covering locality-sensitive hashing.

A fingerprint bit is the majority of that bit over the 64-bit hashes of a
text's word shingles. Each bit position carries a nonzero vector over GF(2) with
``radius + 1`` coordinates. A table belongs to each nonzero vector of that
space and keeps the positions whose vector has an odd product with it. Any
``radius`` differing positions have a common orthogonal vector, and the table
of that vector drops them all: two fingerprints within the radius always share
a key in some table. No pair is missed and no pair list is made: a bucket
yields a spanning forest of its links.

Null and empty texts have fingerprint zero and link like any other. Copies
share a fingerprint; links run between distinct fingerprints, so a group of
copies is one node. A null id is kept, and names no component. An empty table
gives an empty result.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.llm.rows import id_text, map_arrow
from coldom.operators.components import components
from coldom.plans.durable import discard, durable, stored

SEED = 42
BITS = 64
BLOCK = 2048


def shingle_hashes(text: str, words: int) -> np.ndarray:
    """XXH64 of each run of ``words`` words (ASCII white space, A-Z lowered), repeats included."""
    parts = text.encode().lower().split()
    if not parts:
        return np.zeros(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if len(parts) <= words:
        return np.array([digest(b" ".join(parts), SEED)], np.uint64)
    line = b" ".join(parts)
    size = np.fromiter(map(len, parts), np.int64, len(parts))
    end = (np.cumsum(size + 1) - 1).tolist()
    start = [0, *[e + 1 for e in end[: len(parts) - words]]]
    return np.array([digest(line[a:b], SEED) for a, b in zip(start, end[words - 1 :])], np.uint64)


def majority(hashes: np.ndarray) -> int:
    """The bits that over half of the hashes have."""
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)].astype("<u8")
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return sum(1 << i for i in np.flatnonzero(2 * ones > len(hashes)).tolist())


def fingerprint(text: str, words: int = 3) -> int:
    return majority(shingle_hashes(text, words))


def fingerprints(docs: DataFrame, words: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, bits BIGINT`` (the 64 bits as a signed number)."""

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            bits = np.array([fingerprint(t, words) for t in b.column("text").to_pylist()], np.uint64).view(np.int64)
            return {"doc_id": b.column("doc_id"), "bits": bits}

        return batch

    rows = id_text(docs, id_col, text_col)
    return map_arrow(rows, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, bits bigint", make)


def covering_masks(radius: int) -> list[int]:
    """One mask for each nonzero vector; position i carries vector 1 + i mod (2^(radius+1) - 1)."""
    n = (1 << (radius + 1)) - 1
    return [sum(1 << i for i in range(BITS) if ((v & (1 + i % n)).bit_count() & 1)) for v in range(1, n + 1)]


def forest(values: np.ndarray, free: tuple[int, ...], radius: int) -> Iterator[tuple[int, int]]:
    """Links (within ``radius`` bits) that connect what all links connect. All values agree outside the ``free`` bits.

    Above ``BLOCK`` values the free bits are cut into ``radius + 1`` parts; a
    linked pair agrees in one of them, so the values are grouped by each part in turn.
    """
    if len(values) < 2:
        return
    if len(values) > BLOCK and len(free) > radius:
        for part in range(radius + 1):
            own = free[part :: radius + 1]
            mask = np.uint64(sum(1 << i for i in own))
            key = values & mask
            order = np.argsort(key, kind="stable")
            cuts = np.flatnonzero(np.diff(key[order])) + 1
            rest = tuple(i for i in free if i not in own)
            for group in np.split(values[order], cuts):
                yield from forest(group, rest, radius)
        return
    left = values
    while len(left):
        reached, left = left[:1], left[1:]
        while len(reached) and len(left):
            head, reached = reached[0], reached[1:]
            near = np.bitwise_count(left ^ head) <= radius
            yield from ((int(head), int(x)) for x in left[near])
            reached, left = np.concatenate([reached, left[near]]), left[~near]


def links(distinct_bits: DataFrame, radius: int = 3) -> DataFrame:
    """``src, dst``: spanning forests of the links inside the buckets of every table."""
    masks = covering_masks(radius)
    tables = F.array(*[F.struct(F.lit(t).cast("int").alias("t"), F.col("bits").bitwiseAND(F.lit(m - (1 << 64) if m >> 63 else m)).alias("key")) for t, m in enumerate(masks)])
    rows = distinct_bits.select("bits", F.explode(tables).alias("b")).select("b.t", "b.key", "bits")
    n = max(1, int(distinct_bits.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = rows.repartition(n, "t", "key").sortWithinPartitions("t", "key", "bits")
    free = [tuple(i for i in range(BITS) if not m >> i & 1) for m in masks]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = [np.zeros((3, 0), np.int64)]

        def emit(cells: np.ndarray) -> Iterator[pa.RecordBatch]:
            cuts = np.flatnonzero((np.diff(cells[0]) != 0) | (np.diff(cells[1]) != 0)) + 1
            edges = np.concatenate([[0], cuts, [cells.shape[1]]])
            found: list[tuple[int, int]] = []
            for g in np.flatnonzero(np.diff(edges) > 1).tolist():
                a, b = edges[g], edges[g + 1]
                found += forest(cells[2, a:b].view(np.uint64), free[int(cells[0, a])], radius)
            if found:
                pairs = np.array(found, np.uint64).view(np.int64)
                yield pa.RecordBatch.from_pydict({"src": pa.array(pairs[:, 0]), "dst": pa.array(pairs[:, 1])})

        for b in batches:
            new = np.stack([b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("t", "key", "bits")])
            if not new.shape[1]:
                continue
            last = held[-1]
            if last.shape[1] and (last[:2, -1] != new[:2, -1]).any():
                cells = np.concatenate([*held, new], axis=1)
                open_at = cells.shape[1] - int(np.argmax((cells[:2, ::-1] != cells[:2, -1:]).any(0)))
                yield from emit(cells[:, :open_at])
                held = [cells[:, open_at:]]
            elif last.shape[1] or (new[:2, 0] == new[:2, -1]).all():
                held = [*(h for h in held if h.shape[1]), new]
            else:
                open_at = new.shape[1] - int(np.argmax((new[:2, ::-1] != new[:2, -1:]).any(0)))
                yield from emit(new[:, :open_at])
                held = [new[:, open_at:]]
        yield from emit(np.concatenate(held, axis=1))

    return dealt.mapInArrow(run, "src bigint, dst bigint")


def near_duplicates(docs: DataFrame, words: int = 3, radius: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, fingerprint, component_id`` with one row for each row of ``docs``."""
    marks = stored(fingerprints(docs, words, id_col, text_col), "fingerprints")
    distinct = durable(marks.groupBy("bits").agg(F.min("doc_id").alias("least")))
    joined = components(links(distinct.select("bits"), radius))
    classes = distinct.join(joined.withColumnRenamed("node", "bits"), "bits", "left")
    classes = classes.select("bits", "least", F.coalesce("component", "bits").alias("component"))
    smallest = classes.groupBy("component").agg(F.min("least").alias("component_id"))
    by_bits = classes.join(smallest, "component").select("bits", "component_id")
    return marks.join(by_bits, "bits").select("doc_id", F.lower(F.lpad(F.hex("bits"), 16, "0")).alias("fingerprint"), "component_id")


# --- near copies by a similarity of shingle sets -------------------------------------------------

TABLES, MINIMA, NEAREST = 16, 4, 4
RESIDUES = 1 << 20
CHUNK = 1 << 15
_FACTORS = np.random.default_rng(17).integers(0, 1 << 63, TABLES * MINIMA, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_MIX = np.uint64(0x9E6C63D0676A9A99)
WORDS = 16
_ORDERS = np.random.default_rng(29).integers(0, 1 << 63, 64 * WORDS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
MARKS = ("node", "f1", "f2", "n", "label")
SLOTS, RARE = 1 << 20, 64
HOLDS = ("token", "label", "node", "n", "at")


def minima_keys(h: np.ndarray) -> np.ndarray:
    """A key for each table: ``MINIMA`` smallest shingles of the set, each under an order of its own.

    Two sets share a key with a chance of their similarity to the power of
    ``MINIMA``, however many texts there are. The empty set has keys of its own.
    """
    least = np.full(TABLES * MINIMA, ~np.uint64(0))
    for at in range(0, len(h), 4096):
        x = h[at : at + 4096, None] * _FACTORS
        np.minimum(least, (x ^ (x >> np.uint64(32))).min(0), out=least)
    key = np.arange(1, TABLES + 1, dtype=np.uint64) * _MIX
    for m in least.reshape(MINIMA, TABLES):
        key = (key ^ (key >> np.uint64(29)) ^ m) * _MIX
    return key ^ (key >> np.uint64(32))


def sketch(h: np.ndarray) -> np.ndarray:
    """One bit of the smallest shingle under each of ``64 * WORDS`` orders: two sets agree in a bit with a chance of (1 + similarity) / 2."""
    least = np.full(len(_ORDERS), ~np.uint64(0))
    for at in range(0, len(h), 512):
        x = h[at : at + 512, None] * _ORDERS
        np.minimum(least, (x ^ (x >> np.uint64(32))).min(0), out=least)
    return np.packbits((least * _MIX >> np.uint64(63)).astype(np.uint8), bitorder="little").view(np.uint64)


def wide_fingerprint(h: np.ndarray) -> tuple[int, int]:
    """128 majority bits over a set of shingle hashes: of the hashes and of a bijective mix of them."""
    m = (h ^ (h >> np.uint64(29))) * _MIX
    return majority(h), majority(m ^ (m >> np.uint64(32)))


def angle_share(similarity: float) -> float:
    """Expected share of differing bits of two sets of equal size with this Jaccard similarity."""
    return float(np.arccos(2 * similarity / (1 + similarity)) / np.pi)


class Bucket:
    """Members of one bucket: two words of bits, sizes of the shingle sets, nodes, the classes they are in so far and, in later turns, sketches."""

    def __init__(self, cells: np.ndarray, similarity: float, radius: int, turn: int = 0) -> None:
        self.bits, self.size, self.nodes, self.label = cells[:2].view(np.uint64), cells[2], cells[3], cells[4]
        self.similarity, self.radius, self.turn = similarity, radius, turn
        self.sketch = cells[5:].view(np.uint64)
        share = (1 - similarity) / 2
        self.most = 64 * len(self.sketch) * share + 4 * np.sqrt(64 * len(self.sketch) * share * (1 - share))

    def near(self, head: int | np.ndarray, others: np.ndarray, radius: int, rough: bool = False) -> np.ndarray:
        """Bits within the radius, sizes that allow the similarity and, unless ``rough``, sketches that differ in no more bits than the similarity lets differ."""
        apart = np.bitwise_count(self.bits[0, others] ^ self.bits[0, head]) + np.bitwise_count(self.bits[1, others] ^ self.bits[1, head])
        low, high = np.minimum(self.size[others], self.size[head]), np.maximum(self.size[others], self.size[head])
        close = (apart <= radius) & (low >= self.similarity * high)
        if len(self.sketch) and not rough:
            at = np.flatnonzero(close)
            close[at] = self.differing(head if np.ndim(head) == 0 else head[at], others[at]) <= self.most
        return close

    def differing(self, head: int | np.ndarray, others: np.ndarray) -> np.ndarray:
        """Differing bits of the sketches, without them of the two words."""
        words = self.sketch if len(self.sketch) else self.bits
        return np.bitwise_count(words[:, others] ^ words[:, np.atleast_1d(head)]).sum(0, dtype=np.int64)

    def links(self) -> Iterator[tuple[int, int]]:
        """Two spanning forests, from either end of the turn's order, that prefer close pairs.

        Each wider radius only links what narrower ones left apart. A pair that
        the texts refute may hide another; the second forest and later turns have other centres, and
        later turns link every member to the nearest ones of other classes as well.
        """
        if self.turn:
            yield from self.strangers(NEAREST * self.turn)
        up = np.argsort(self.nodes.view(np.uint64) * _FACTORS[self.turn % len(_FACTORS)], kind="stable") if self.turn else np.arange(len(self.nodes))
        yield from self.forest(up)
        if len(up) > 2:
            yield from self.forest(up[::-1])

    def forest(self, order: np.ndarray) -> Iterator[tuple[int, int]]:
        label = np.unique(self.label, return_inverse=True)[1]
        for part in range(1, 5):
            left = order
            while len(left):
                reached, left = left[:1], left[1:]
                while len(reached) and len(left):
                    head, reached = reached[0], reached[1:]
                    close = self.near(head, left, self.radius * part // 4)
                    found = left[close]
                    other, first = np.unique(label[found], return_index=True)
                    for x in found[first[other != label[head]]].tolist():
                        yield int(self.nodes[head]), int(self.nodes[x])
                    if len(found):
                        label[np.isin(label, other)] = label[head]
                    reached, left = np.concatenate([reached, found]), left[~close]

    def strangers(self, k: int) -> Iterator[tuple[int, int]]:
        """Each member with the ``k`` nearest members of other classes within the radius."""
        for i in range(len(self.nodes)):
            others = np.flatnonzero(self.label != self.label[i])
            others = others[self.near(i, others, self.radius)]
            if len(others) > k:
                others = others[np.argpartition(self.differing(i, others), k - 1)[:k]]
            yield from ((int(self.nodes[i]), int(self.nodes[j])) for j in others.tolist())

    def centres(self) -> np.ndarray:
        """Members that have every other one within the radius of some of them."""
        left, out = np.arange(len(self.nodes)), []
        while len(left):
            out.append(left[0])
            left = left[1:][~self.near(left[0], left[1:], self.radius, rough=True)]
        return np.array(out)


def bucket_links(cells: np.ndarray, similarity: float, radius: int, turn: int = 0, small: int = 32) -> Iterator[tuple[int, int]]:
    """Links of all buckets of ``bucket, f1, f2, n, node, label`` and sketch rows, sorted by bucket; small buckets without a close pair are passed over at once."""
    edges = np.concatenate([[0], np.flatnonzero(np.diff(cells[0])) + 1, [cells.shape[1]]])
    count = np.diff(edges)
    whole = Bucket(cells[1:], similarity, radius)
    wanted = count > small
    number = np.repeat(np.arange(len(count)), count)
    at = np.flatnonzero(np.repeat((count > 1) & ~wanted, count))
    for step in range(1, small):
        at = at[at + step < edges[number[at] + 1]]
        if not len(at):
            break
        wanted[number[at[whole.near(at, at + step, radius)]]] = True
    for g in np.flatnonzero(wanted).tolist():
        yield from Bucket(cells[1:, edges[g] : edges[g + 1]], similarity, radius, turn).links()


def _bucket_pass(rows: DataFrame, similarity: float, radius: int, turn: int, last: bool) -> DataFrame:
    """``src, dst`` of links and, of buckets that a task or a chunk cuts, the rows of centres (``bucket, f1, f2, n, node, label``, sketches if any).

    Rows are dealt by ranges of bucket and node, so a large bucket lies in
    several tasks, and a task looks at chunks of at most ``CHUNK`` rows. With
    ``last`` buckets come whole and only those above a chunk give centres.
    """
    names = tuple(rows.columns)
    n = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = (rows.repartition(n, "bucket") if last else rows.repartitionByRange(n, "bucket", "node")).sortWithinPartitions("bucket", "node")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, first = np.zeros((len(names), 0), np.int64), None  # first: the bucket that an earlier task may have begun
        cut = None  # the bucket whose rows so far came in chunks

        def emit(cells: np.ndarray, ends: bool) -> Iterator[pa.RecordBatch]:
            nonlocal cut
            src, dst = zip(*found) if (found := list(bucket_links(cells, similarity, radius, turn))) else ((), ())
            open_buckets = {cut, first if not last else None, int(cells[0, -1]) if ends else None} - {None}
            kept = []
            for b in open_buckets:
                own = cells[:, cells[0] == b]
                if own.shape[1]:
                    kept.append(own[:, Bucket(own[1:], similarity, radius).centres()])
            cut = int(cells[0, -1]) if ends else None
            centres = np.concatenate(kept, axis=1) if kept else np.zeros((len(names), 0), np.int64)
            nothing = [None] * centres.shape[1]
            columns = [pa.array([*side, *nothing], pa.int64()) for side in (src, dst)]
            columns += [pa.array([None] * len(src) + c.tolist(), pa.int64()) for c in centres]
            if len(columns[0]):
                yield pa.RecordBatch.from_arrays(columns, ["src", "dst", *names])

        for b in batches:
            if not b.num_rows:
                continue
            new = np.stack([b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in names])
            first = int(new[0, 0]) if first is None else first
            cells = np.concatenate([held, new], axis=1)
            while True:
                differs = np.flatnonzero(cells[0] != cells[0, -1])
                open_at = int(differs[-1]) + 1 if len(differs) else 0
                if open_at:
                    yield from emit(cells[:, :open_at], False)
                    cells = cells[:, open_at:]
                if cells.shape[1] <= CHUNK:
                    break
                yield from emit(cells[:, :CHUNK], True)
                cells = cells[:, CHUNK:]
            held = cells
        if held.shape[1]:
            yield from emit(held, not last)

    return dealt.mapInArrow(run, "src bigint, dst bigint, " + ", ".join(f"{c} bigint" for c in names))


def close_pairs(nodes: DataFrame, similarity: float, turn: int = 0, radius: int = 3) -> DataFrame:
    """``src, dst``: pairs of spanning forests of the buckets of all tables. ``nodes`` has node, f1, f2, n, keys, label and, for a narrower choice, sketches.

    The covering masks give tables that no pair within ``radius`` bits of the
    first fingerprint escapes, the keys of smallest shingles those of the pairs
    farther apart. Links lie within the bits that the similarity lets differ, and
    between different labels. A bucket links its closest members first, starting from the ends of the order,
    so a large group of copies gives much the same pairs in every table.
    Buckets that are cut go on with their chunks' centres.
    """
    share = angle_share(similarity)
    within = int(np.ceil(2 * BITS * share + 3 * np.sqrt(2 * BITS * share * (1 - share))))
    signed = lambda m: m - (1 << 64) if m >> 63 else m
    covering = F.array(*[F.xxhash64(F.lit(t), F.col("f1").bitwiseAND(F.lit(signed(m)))) for t, m in enumerate(covering_masks(radius))])
    columns = ("bucket", "f1", "f2", "n", "node", "label", *(c for c in nodes.columns if c not in {*MARKS, "keys"}))
    rows = nodes.select(F.explode(F.concat("keys", covering)).alias("bucket"), *columns[1:])
    out, last = None, False
    while True:
        made = stored(_bucket_pass(rows, similarity, within, turn, last), "bucket-pass")
        pairs = made.where("src is not null").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
        out = pairs if out is None else out.unionByName(pairs)
        rows, last = made.where("bucket is not null").select(*columns), True
        if rows.isEmpty():
            return out.distinct()


def set_similarity(x: np.ndarray, y: np.ndarray) -> float:
    """Jaccard similarity of two sorted sets of shingle hashes."""
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both / (len(x) + len(y) - both) if len(x) or len(y) else 1.0


def shingle_set(text: str, words: int) -> np.ndarray:
    return np.unique(shingle_hashes(text, words))


def one_text(wanted: DataFrame, texts: DataFrame) -> DataFrame:
    """``node, text`` of the wanted nodes (distinct). Only texts with a wanted node's residue are moved."""
    residue = F.pmod(F.col("node"), F.lit(RESIDUES))
    some = texts.join(F.broadcast(wanted.select(residue.alias("residue")).distinct()), residue == F.col("residue"), "left_semi")  # at most RESIDUES rows are broadcast
    return some.join(wanted, "node").groupBy("node").agg(F.min("text").alias("text"))


def sketched(wanted: DataFrame, texts: DataFrame, words: int) -> DataFrame:
    """``node, s0, s1, ...``: sketches of the wanted nodes' texts."""

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            rows = np.stack([sketch(shingle_set(t, words)) for t in b.column("text").to_pylist()]).view(np.int64)
            return {"node": b.column("node")} | {f"s{k}": rows[:, k] for k in range(WORDS)}

        return batch

    return map_arrow(one_text(wanted, texts), "node bigint, " + ", ".join(f"s{k} bigint" for k in range(WORDS)), make)


def confirmed(pairs: DataFrame, texts: DataFrame, words: int, similarity: float) -> DataFrame:
    """The pairs whose texts' sets of shingles have the similarity."""
    wanted = pairs.select(F.col("src").alias("node")).unionByName(pairs.select(F.col("dst").alias("node"))).distinct()
    known = durable(one_text(wanted, texts))
    side = lambda c, t: known.select(F.col("node").alias(c), F.col("text").alias(t))
    both = pairs.join(side("src", "a"), "src").join(side("dst", "b"), "dst").select("src", "dst", "a", "b")

    def make():
        last: list = ["", np.zeros(0, np.uint64)]  # neighbouring rows often share a text

        def shingles(text: str) -> np.ndarray:
            if text != last[0]:
                last[:] = text, shingle_set(text, words)
            return last[1]

        def batch(b: pa.RecordBatch) -> dict:
            fine = pa.array([set_similarity(shingle_set(x, words), shingles(y)) >= similarity for x, y in zip(b.column("a").to_pylist(), b.column("b").to_pylist())], pa.bool_())
            return {c: b.column(c).filter(fine) for c in ("src", "dst")}

        return batch

    out = durable(map_arrow(both, "src bigint, dst bigint", make))
    discard(known)
    return out


def first_size(n: int, similarity: float) -> int:
    """How many first shingles of a set, in any order that all sets share, hold one that each set with this similarity has among its own first ones."""
    return n - int(np.ceil(similarity * n - 1e-9)) + 1


def set_or_mark(text: str, words: int) -> np.ndarray:
    """The set of shingles, sorted; a single zero stands for the empty set, so that empty sets share it."""
    h = shingle_set(text, words)
    return h if len(h) else np.zeros(1, np.uint64)


def frequent_slots(texts: DataFrame, words: int, similarity: float) -> np.ndarray:
    """Bits of the slots (the shingle's last 20 bits) that far more first shingles fall into than into others."""

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            sets = [set_or_mark(t, words) for t in b.column("text").to_pylist()]
            slot, n = np.unique(np.concatenate([h[: first_size(len(h), similarity)] for h in sets]) % np.uint64(SLOTS), return_counts=True)
            return {"slot": slot.astype(np.int32), "n": n.astype(np.int64)}

        return batch

    most = map_arrow(texts, "slot int, n bigint", make).groupBy("slot").agg(F.sum("n").alias("n")).where(F.col("n") > RARE).toArrow()
    n = np.zeros(SLOTS, np.int64)
    n[most.column("slot").to_numpy()] = most.column("n").to_numpy()
    return np.packbits(n > RARE + 4 * n.mean())


def parities(h: np.ndarray) -> bytes:
    """64 * ``WORDS`` bits, each the parity of the shingles that fall into it: two sets differ in at least as many shingles as in bits."""
    return np.packbits(np.bincount((h * _MIX >> np.uint64(32)).astype(np.int64) % (64 * WORDS), minlength=64 * WORDS) & 1).tobytes()


def first_shingles(texts: DataFrame, words: int, similarity: float, frequent: np.ndarray) -> DataFrame:
    """``node, n, bits, tokens``: each different text's first shingles in the order that has those of frequent slots last."""

    def make():
        late = np.unpackbits(frequent).astype(bool)

        def batch(b: pa.RecordBatch) -> dict:
            n, bits, tokens = [], [], []
            for t in b.column("text").to_pylist():
                h = set_or_mark(t, words)
                last = late[h % np.uint64(SLOTS)]
                n.append(len(h))
                bits.append(parities(h))
                tokens.append(np.concatenate([h[~last], h[last]])[: first_size(len(h), similarity)])
            ends = np.cumsum([0, *map(len, tokens)]).astype(np.int32)
            return {"node": b.column("node"), "n": np.array(n, np.int64), "bits": pa.array(bits, pa.binary()), "tokens": pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(tokens).view(np.int64)))}

        return batch

    return map_arrow(texts, "node bigint, n bigint, bits binary, tokens array<bigint>", make).dropDuplicates(["node"])


def holder_pairs(cells: np.ndarray, bits: np.ndarray, similarity: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of rows of ``HOLDS``, sorted by token and label, that share a token but no label and may have the similarity.

    That is, by their sizes, by their places of this token, if it is the first one that both have, and by their
    parities, if there are any.
    """
    token, label, _, n, at = cells
    rows = np.arange(len(token))
    token_end, label_end = (np.append(t, len(token))[np.searchsorted(t, rows, side="right")] for t in (np.flatnonzero(d) + 1 for d in (np.diff(token) != 0, (np.diff(token) != 0) | (np.diff(label) != 0))))
    x, step = np.flatnonzero(label_end < token_end), 0
    while len(x := x[label_end[x] + step < token_end[x]]):
        i, j = x, label_end[x] + step
        step += 1
        need = similarity / (1 + similarity) * (n[i] + n[j]) - 1e-6
        good = (np.minimum(n[i] - at[i], n[j] - at[j]) >= need) & (np.minimum(n[i], n[j]) >= similarity * np.maximum(n[i], n[j]) - 1e-6)
        i, j, need = i[good], j[good], need[good]
        if len(bits) and len(i):
            good = np.bitwise_count(bits[:, i] ^ bits[:, j]).sum(0, dtype=np.int64) <= n[i] + n[j] - 2 * need
            i, j = i[good], j[good]
        if len(i):
            yield i, j


def _by_token(rows: DataFrame, similarity: float, pairs: bool) -> DataFrame:
    """Of rows of ``HOLDS``, and ``bits`` if there are any: ``src, dst`` of the pairs, or else the rows that are in some pair."""
    n = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    with_bits = "bits" in rows.columns

    def emit(held: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
        cells, bits = (np.concatenate(part, axis=1) for part in zip(*held))
        wanted = np.zeros(cells.shape[1], bool)
        for i, j in holder_pairs(cells, bits, similarity):
            if pairs:
                a, b = cells[2, i], cells[2, j]
                yield pa.RecordBatch.from_pydict({"src": pa.array(np.minimum(a, b)), "dst": pa.array(np.maximum(a, b))})
            else:
                wanted[i] = wanted[j] = True
        if wanted.any():
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cells[:, wanted]], list(HOLDS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []
        for b in batches:
            if not b.num_rows:
                continue
            new = np.stack([b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in HOLDS])
            bits = np.frombuffer(b"".join(b.column("bits").to_pylist()), np.uint64).reshape(-1, WORDS).T if with_bits else np.zeros((0, b.num_rows), np.uint64)
            goes = np.flatnonzero(new[0] != new[0, -1])
            open_at = int(goes[-1]) + 1 if len(goes) else 0  # the last token may go on
            if open_at or held and held[-1][0][0, -1] != new[0, -1]:
                yield from emit([*held, (new[:, :open_at], bits[:, :open_at])])
                held = []
            held.append((new[:, open_at:], bits[:, open_at:]))
        if held:
            yield from emit(held)

    return rows.repartition(n, "token").sortWithinPartitions("token", "label").mapInArrow(run, "src bigint, dst bigint" if pairs else ", ".join(f"{c} bigint" for c in HOLDS))


def remaining_pairs(firsts: DataFrame, classes: DataFrame, similarity: float) -> DataFrame:
    """``src, dst``: every pair of different classes that may have the similarity, none left out.

    Two sets that have it share one of their first shingles, whatever the order. Parities are only moved for rows
    that could be in a pair without them, and pairs only made if parities allow.
    """
    known = firsts.join(classes, "node", "left").withColumn("label", F.coalesce("component", "node"))
    rows = known.select("label", "node", "n", F.posexplode("tokens").alias("at", "token")).select(*[F.col(c).cast("bigint").alias(c) for c in HOLDS])
    some = stored(_by_token(rows, similarity, False), "holders")
    return _by_token(some.join(firsts.select("node", "bits"), "node"), similarity, True).distinct()


def near_copy_nodes(texts: DataFrame, words: int = 5, similarity: float = 0.8) -> DataFrame:
    """``node, component``: for each different text, by its XXH64 ``node``, the smallest node of its class.

    ``texts`` has ``node, text`` with any number of rows for a text. Two texts are linked if the
    Jaccard similarity of their sets of ``words``-word shingles is at least ``similarity``; classes are what links connect.
    A pair that the texts refute may have hidden another one in its forest. On the way between two hidden
    texts each one's own class ends at a refuted pair, so the classes with such ends have further turns, in
    other orders, between classes only and with ever more of the nearest strangers, until a turn finds nothing new.
    There are few of these classes, so from then on their nodes carry long sketches: these leave out the pairs far below the
    similarity, of which a large group of loose copies has as many as it has members squared.
    Keys, fingerprints and sketches miss some pairs, so at the end an exact join confirms or refutes every pair between
    different classes that may have the similarity: no link is left out.
    """

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            sets = [shingle_set(t, words) for t in b.column("text").to_pylist()]
            bits = np.array([wide_fingerprint(h) for h in sets], np.uint64).reshape(-1, 2).view(np.int64)
            keys = np.concatenate([minima_keys(h) for h in sets]).view(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(keys) + 1, TABLES, dtype=np.int32)), pa.array(keys))
            return {"node": b.column("node"), "f1": bits[:, 0], "f2": bits[:, 1], "n": np.array([len(h) for h in sets], np.int64), "keys": lists}

        return batch

    marks = map_arrow(texts, "node bigint, f1 bigint, f2 bigint, n bigint, keys array<bigint>", make)
    distinct = durable(marks.dropDuplicates(["node"]))
    nodes, links, tried = distinct.withColumn("label", F.col("node")), None, None
    for turn in itertools.count():
        pairs = close_pairs(nodes, similarity, turn)
        pairs = durable(pairs if tried is None else pairs.join(tried, ["src", "dst"], "left_anti"))
        new = confirmed(pairs, texts, words, similarity)
        if turn and new.isEmpty():
            break
        links = new if links is None else links.unionByName(new)
        tried = pairs if tried is None else tried.unionByName(pairs)
        classes = durable(components(links))
        refuted = pairs.join(new, ["src", "dst"], "left_anti").select(F.explode(F.array("src", "dst")).alias("node")).distinct()
        ends = durable(refuted.join(classes, "node", "left").select("node", F.coalesce("component", "node").alias("label")))
        if ends.isEmpty():
            break
        again = classes.select("node", F.col("component").alias("label")).join(ends.select("label").distinct(), "label", "left_semi")
        doubtful = durable(again.unionByName(ends).distinct().select("node", "label"))
        if not turn:  # later turns have no other nodes
            long = durable(distinct.join(sketched(doubtful.select("node"), texts, words), "node"))
        nodes = long.join(doubtful, "node")
    firsts = durable(first_shingles(texts, words, similarity, frequent_slots(texts, words, similarity)))
    rest = durable(remaining_pairs(firsts, classes, similarity).join(tried, ["src", "dst"], "left_anti"))
    missed = confirmed(rest, texts, words, similarity)
    if not missed.isEmpty():
        classes = durable(components(links.unionByName(missed)))
    return distinct.select("node").join(classes, "node", "left").select("node", F.coalesce("component", "node").alias("component"))


def with_nodes(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``doc_id, node, text``; null text is empty."""
    rows = id_text(docs, id_col, text_col)
    return rows.select("doc_id", F.xxhash64("text").alias("node"), "text")


def near_copy_classes(docs: DataFrame, words: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, component_id`` for each row of ``docs``: classes of texts connected by a Jaccard similarity of at least ``similarity``.

    At this similarity two 64-bit fingerprints differ in about ten positions, too
    many for masks that cover every choice of positions: masks cover a radius of
    three, and ``TABLES`` tables by ``MINIMA`` smallest shingles, a number that does not grow with the
    input, take in most of the rest. A pair right at 0.8 escapes the latter with a chance of 0.0002, one at 0.9 with 1e-7,
    and some are farther apart in bits than looked at; an exact join between the classes found takes in these.
    Pairs found are confirmed on the whole texts.

    Equal texts are one node (a 64-bit hash of the text), so ids may be of any
    type, repeated or null; the class is named by its smallest id, null if none
    of its rows has one. Null and empty texts are one class.
    """
    rows = with_nodes(docs, id_col, text_col)
    classes = near_copy_nodes(rows.select("node", "text"), words, similarity)
    marks = rows.select("doc_id", "node").join(classes, "node")
    least = marks.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    return marks.join(least, "component").select("doc_id", "component_id")


def one_of_each(docs: DataFrame, words: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` without near copies: of each class that with the smallest id stays.

    Rows without an id come last. Of rows that share id and text one stays; rows that share an id but not
    the text are different documents. Other columns are kept as they are, whatever their names.
    """
    rows = with_nodes(docs, id_col, text_col)
    classes = near_copy_nodes(rows.select("node", "text"), words, similarity)
    order = lambda *more: F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", *more)
    least = rows.groupBy("node").agg(F.min(order()).alias("least")).select("node", "least.doc_id")
    first = least.join(classes, "node").groupBy("component").agg(F.min(order("node")).alias("first")).select("first.node", F.xxhash64("first.doc_id").alias("mark"))
    whole = docs.select(F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("node"), F.col(id_col).alias("doc_id"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"))
    place = ["node", "mark"]  # by text and id, so that the copies of a text don't meet in one task
    kept = whole.withColumn("mark", F.xxhash64("doc_id")).join(first, place, "left_semi")  # the one time that whole rows are moved
    return kept.groupBy(place).agg(F.min_by("row", order()).alias("row")).select("row.*")
