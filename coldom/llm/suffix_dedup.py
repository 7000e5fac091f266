"""Exact repeated substrings through a logarithmic family of suffix arrays.

A byte is removed if a ``length``-byte string that covers it starts at another
place too. Every window of ``length`` bytes is filed under its minimizer: the
smallest hash of the shorter strings inside it, the leftmost at a tie. Equal
windows have equal minimizers at equal offsets, so a match never leaves its
group, and consecutive windows with one minimizer travel as one span.

1. Equal spans of a document (text that repeats with a short period has one in
   every few bytes) are one row with their number and the bytes they cover.
   Minimizers of all documents are counted; one with a single span is done. The
   other spans, with a 128-bit digest, are counted. A span whose digest occurs
   again is repeated as a whole, and one of the copies stands for all.
2. The bytes of spans in groups with different contents are fetched, and each
   group goes through an index family: batches get a suffix array, are scanned
   against all levels by merging, and levels of equal rank merge. A key stays
   in the family once, so common strings don't pile up.
3. Groups of over ``HOT`` different spans (a passage that a great many documents
   share, in ever new surroundings) are too large for one task. Their spans are
   sorted over all tasks by what follows the minimizer, and by what precedes it
   read backwards: a distributed suffix array. Common prefixes with the next
   entries give windows that certainly repeat and bounds for those that may.
   Windows in between, if any, are counted one by one by 128-bit digests.

``StoredFamily`` keeps the levels as tables, so that a new batch of documents is
scanned against what came before it.

Null and empty texts, and texts shorter than ``length``, lose nothing. Copies of
a long text are removed whole, everywhere, repeated rows included. Very long
texts are worked off in overlapping pieces. Other columns are not looked at.
"""

from __future__ import annotations

import hashlib
import uuid
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coldom.llm.rows import map_arrow
from coldom.plans.durable import discard, stored

GRAM = 48
HOT = 256
BATCH = 16
PIECE = 1 << 19
_POSITION = np.uint64((1 << 20) - 1)
_BASE = 0x9E3779B97F4A7C15 | 1
_powers = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}


def _power(which: str, n: int) -> np.ndarray:
    """Powers of the base, or of its inverse, modulo 2^64."""
    have = _powers[which]
    while len(have) < n:
        base = _BASE if which == "up" else pow(_BASE, -1, 1 << 64)
        have = np.concatenate([have, have * np.uint64(pow(base, len(have), 1 << 64))])
    _powers[which] = have
    return have[:n]


def gram_hashes(raw: np.ndarray, gram: int) -> np.ndarray:
    """A 64-bit hash of each ``gram`` bytes; equal strings have equal hashes."""
    n = len(raw)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * _power("up", n), out=sums[1:])
    h = (sums[gram:] - sums[:-gram]) * _power("down", n - gram + 1)
    h ^= h >> np.uint64(31)
    h *= np.uint64(0x7FB5D329728EA185)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x81DADEF4BC2DD44D)
    return h ^ (h >> np.uint64(33))


def spans(raw: bytes, length: int, gram: int = GRAM) -> Iterator[tuple[int, int, int, int]]:
    """(minimizer hash, first window start, number of windows, place of the minimizer from there) of runs of windows with one minimizer."""
    gram = min(gram, length)
    width = length - gram + 1
    for base in range(0, max(0, len(raw) - length + 1), PIECE):
        part = np.frombuffer(raw[base : base + PIECE + length - 1], np.uint8)
        if len(part) < length:
            continue
        h = gram_hashes(part, gram)
        key = h & ~_POSITION | np.arange(len(h), dtype=np.uint64)
        n = len(h)
        whole = np.full(-(-n // width) * width, np.uint64(0xFFFFFFFFFFFFFFFF))
        whole[:n] = key
        grid = whole.reshape(-1, width)
        ahead = np.minimum.accumulate(grid, axis=1).ravel()
        back = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
        anchor = (np.minimum(back[: n - width + 1], ahead[width - 1 : n]) & _POSITION).astype(np.int64)
        cuts = np.flatnonzero(np.diff(anchor)) + 1
        first = np.concatenate([[0], cuts])
        run = np.diff(np.concatenate([first, [len(anchor)]]))
        for a, s, r, at in zip(h[anchor[first]].view(np.int64).tolist(), first.tolist(), run.tolist(), anchor[first].tolist()):
            yield a, base + s, r, at - s


def keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``doc_id, text`` and a key that repeated rows share."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    key = F.concat_ws(":", F.coalesce(F.col(id_col).cast("string"), F.lit("null")), F.lower(F.hex(F.xxhash64(text))))
    return docs.select(F.col(id_col).alias("doc_id"), text.alias("text"), key.alias("key"))


def covered(places: list[tuple[int, int]]) -> list[dict[str, int]]:
    """The bytes of places (start, stop) in the order of their starts, as maximal ranges."""
    out: list[dict[str, int]] = []
    for start, stop in places:
        if out and start <= out[-1]["stop"]:
            out[-1]["stop"] = max(out[-1]["stop"], stop)
        else:
            out.append({"start": start, "stop": stop})
    return out


def span_table(rows: DataFrame, length: int) -> DataFrame:
    """``mini, d1, d2, key, start, run, off, n, cuts`` of all documents of at least ``length`` bytes.

    A row for each content of a document: the first place, the number ``n`` of places and,
    if there are several, the bytes they cover.
    """

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            out: list[tuple] = []
            for key, text in zip(b.column("key").to_pylist(), b.column("text").to_pylist()):
                raw = text.encode()
                if len(raw) < length:
                    continue
                found = [(xxhash.xxh3_128_intdigest(raw[s : s + r + length - 1]), mini, s, r, off) for mini, s, r, off in spans(raw, length)]
                again: dict[int, list[tuple[int, int]]] = {}
                if len({f[0] for f in found}) < len(found):
                    for d, _, s, r, _ in found:
                        again.setdefault(d, []).append((s, s + r + length - 1))
                for d, mini, s, r, off in found:
                    places = again.get(d, ())
                    if len(places) < 2 or places[0][0] == s:
                        out.append((mini, (d >> 64) - (1 << 63), (d & (1 << 64) - 1) - (1 << 63), key, s, r, off, max(1, len(places)), covered(places) if len(places) > 1 else None))
            columns = list(zip(*out)) or [()] * 9
            cuts = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), cuts)
            return {k: pa.array(c, t) for k, c, t in zip(("mini", "d1", "d2", "key", "start", "run", "off", "n", "cuts"), columns, kinds)}

        return batch

    long = rows.where(F.octet_length("text") >= length).select("key", "text")
    return map_arrow(long, "mini bigint, d1 bigint, d2 bigint, key string, start int, run int, off int, n int, cuts array<struct<start:int,stop:int>>", make)


class Level:
    """A suffix array cut off at the window length: sorted keys and where each starts."""

    def __init__(self, keys: np.ndarray, owners: np.ndarray, rank: int):
        self.keys, self.owners, self.rank = keys, owners, rank


class SuffixFamily:
    """Levels of suffix arrays whose ranks fall; ``hit`` collects the owners of repeated windows."""

    def __init__(self, length: int):
        self.length, self.levels, self.hit = length, [], []

    def add(self, batch: list[tuple[int, bytes, int]]) -> None:
        """A batch of (first owner number, bytes, number of windows): owner numbers count the windows."""
        parts, owners = [], []
        for owner, raw, run in batch:
            parts.append(np.ndarray((run,), f"S{self.length}", raw, strides=(1,)).copy())
            owners.append(np.arange(owner, owner + run))
        keys, owners = np.concatenate(parts), np.concatenate(owners)
        order = np.argsort(keys, kind="stable")
        new = self._single(keys[order], owners[order], 0)
        for level in self.levels:
            at = np.searchsorted(level.keys, new.keys)
            inside = at < len(level.keys)
            same = np.zeros(len(at), bool)
            same[inside] = level.keys[at[inside]] == new.keys[inside]
            self.hit += [new.owners[same], level.owners[at[same]]]
        while self.levels and self.levels[-1].rank == new.rank:
            old = self.levels.pop()
            keys, owners = np.concatenate([old.keys, new.keys]), np.concatenate([old.owners, new.owners])
            order = np.argsort(keys, kind="stable")
            new = self._single(keys[order], owners[order], new.rank + 1)
        self.levels.append(new)

    def _single(self, keys: np.ndarray, owners: np.ndarray, rank: int) -> Level:
        """One entry for each key; owners of keys that occur again are hits."""
        again = keys[1:] == keys[:-1]
        if again.any():
            double = np.zeros(len(keys), bool)
            double[1:] |= again
            double[:-1] |= again
            self.hit.append(owners[double])
            first = np.concatenate([[True], ~again])
            keys, owners = keys[first], owners[first]
        return Level(keys, owners, rank)

    def hits(self) -> np.ndarray:
        return np.unique(np.concatenate(self.hit)) if self.hit else np.zeros(0, np.int64)


def ranges(at: np.ndarray) -> list[tuple[int, int]]:
    """Runs of consecutive numbers as (first, last)."""
    if not len(at):
        return []
    cuts = np.flatnonzero(np.diff(at) != 1)
    return list(zip(at[np.concatenate([[0], cuts + 1])].tolist(), at[np.concatenate([cuts, [len(at) - 1]])].tolist()))


def group_repeats(entries: list[tuple[str, int, int, bytes]], length: int) -> list[tuple[str, int, int]]:
    """(key, first byte, byte after the last) of repeated windows among the spans of one minimizer."""
    family, first, total = SuffixFamily(length), [], 0
    for at in range(0, len(entries), BATCH):
        batch = []
        for _, _, run, raw in entries[at : at + BATCH]:
            first.append(total)
            batch.append((total, raw, run))
            total += run
        family.add(batch)
    hits, out = family.hits(), []
    owner = np.searchsorted(np.array(first), hits, side="right") - 1
    for e in np.unique(owner).tolist():
        key, start, _, _ = entries[e]
        out += [(key, start + a - first[e], start + b - first[e] + length) for a, b in ranges(hits[owner == e])]
    return out


def _index(entries: DataFrame, length: int) -> DataFrame:
    """Repeated spans of the groups that fit a task; rows come sorted by minimizer."""
    n = int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = entries.select("mini", "key", "start", "run", "raw").repartition(n, "mini").sortWithinPartitions("mini")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mini, group, out = None, [], []
        for b in batches:
            for m, *entry in zip(*(b.column(c).to_pylist() for c in ("mini", "key", "start", "run", "raw"))):
                if m != mini:
                    out += group_repeats(group, length)
                    mini, group = m, []
                group.append(tuple(entry))
            if out:
                yield _spans(out)
                out = []
        out += group_repeats(group, length)
        if out:
            yield _spans(out)

    return dealt.mapInArrow(run, "key string, start int, stop int")


def _spans(rows: list[tuple[str, int, int]]) -> pa.RecordBatch:
    key, start, stop = zip(*rows)
    return pa.RecordBatch.from_arrays([pa.array(key, pa.string()), pa.array(start, pa.int32()), pa.array(stop, pa.int32())], ["key", "start", "stop"])


def common(a: bytes, b: bytes) -> int:
    """Length of the common prefix."""
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    low = 0
    while low < n - 1:
        mid = (low + n) // 2
        low, n = (mid, n) if a[low:mid] == b[low:mid] else (low, mid)
    return low


def _sorted_neighbours(entries: DataFrame, length: int, parts: int) -> DataFrame:
    """What each span shares with the spans next to it in the order of what follows (side 0) or precedes (side 1) the minimizer.

    ``reach`` is the longest match with any other span, or everything where a
    task's rows begin or end; ``known`` are windows that a neighbour repeats.
    """

    def sides(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            columns = {c: b.column(c).to_pylist() for c in ("mini", "key", "start", "run", "off", "raw")}
            after = [raw[o:] for raw, o in zip(columns["raw"], columns["off"])]
            before = [raw[:o][::-1] for raw, o in zip(columns["raw"], columns["off"])]
            for side, ctx, other in ((0, after, before), (1, before, after)):
                own = [b.column(c) for c in ("mini", "key", "start", "run", "off")]
                yield pa.RecordBatch.from_arrays([*own, pa.array([side] * b.num_rows, pa.int32()), pa.array(ctx, pa.binary()), pa.array(other, pa.binary())], [*list(columns)[:5], "side", "ctx", "other"])

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ("mini", "key", "start", "run", "off", "side", "ctx", "other")
        last, waiting, out = None, None, []

        def done(row, reach, known):
            mini, key, start, run, off, side, *_ = row
            out.append((mini, key, start, run, off, side, reach, [{"lo": a, "hi": z} for a, z in known]))

        def flush() -> pa.RecordBatch:
            columns = list(zip(*out))
            kinds = (pa.int64(), pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.struct([("lo", pa.int32()), ("hi", pa.int32())])))
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], [*names[:6], "reach", "known"])

        def windows(row, right: int, left: int) -> tuple[int, int]:
            return max(0, row[4] - left), min(row[3] - 1, row[4] - length + right)

        for b in batches:
            for row in zip(*(b.column(c).to_pylist() for c in names)):
                if last is None:
                    waiting = (row, len(row[6]), [])
                elif last[0] != row[0] or last[5] != row[5]:
                    done(*waiting)
                    waiting = (row, 0, [])
                else:
                    same, across = common(last[6], row[6]), common(last[7], row[7])
                    right, left = (same, across) if row[5] == 0 else (across, same)
                    first, second = windows(last, right, left), windows(row, right, left)
                    done(waiting[0], max(waiting[1], same), waiting[2] + [first] * (first[0] <= first[1]))
                    waiting = (row, same, [second] * (second[0] <= second[1]))
                last = row
            if out:
                yield flush()
        if waiting is not None:
            done(waiting[0], len(waiting[0][6]), waiting[2])
            yield flush()

    turned = entries.select("mini", "key", "start", "run", "off", "raw").mapInArrow(sides, "mini bigint, key string, start int, run int, off int, side int, ctx binary, other binary")
    order = ["mini", "side", "ctx", "key", "start"]  # the place, so that a great many equal contexts don't meet in one task
    dealt = turned.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    return dealt.mapInArrow(look, "mini bigint, key string, start int, run int, off int, side int, reach int, known array<struct<lo:int,hi:int>>")


def _digests(rows: DataFrame, length: int, counted: bool) -> DataFrame:
    """Digests of the windows ``todo`` of each span: with their place, or just counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found: list[tuple[bytes, str, int]] = []
            for key, start, raw, todo in zip(*(b.column(c).to_pylist() for c in ("key", "start", "raw", "todo"))):
                found += [(xxhash.xxh3_128_digest(raw[w : w + length]), key, start + w) for w in todo]
            if not found:
                continue
            w, key, start = zip(*found)
            if counted:
                tally = Counter(w)
                yield pa.RecordBatch.from_arrays([pa.array(tally.keys(), pa.binary()), pa.array(tally.values(), pa.int64())], ["w", "n"])
            else:
                yield pa.RecordBatch.from_arrays([pa.array(w, pa.binary()), pa.array(key, pa.string()), pa.array(start, pa.int32())], ["w", "key", "start"])

    return rows.select("key", "start", "raw", "todo").mapInArrow(run, "w binary, n bigint" if counted else "w binary, key string, start int")


def _large_groups(entries: DataFrame, length: int) -> DataFrame:
    """Repeated windows of the groups that no task should hold."""
    parts = int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    passes = _sorted_neighbours(entries, length, parts).unionByName(_sorted_neighbours(entries, length, parts + 1))
    place = ["mini", "key", "start"]
    reach = lambda side: F.min(F.when(F.col("side") == side, F.col("reach")))  # noqa: E731  the other pass knows what a task's edge doesn't
    seen = stored(passes.groupBy(*place, "run", "off").agg(reach(0).alias("right"), reach(1).alias("left"), F.flatten(F.collect_list("known")).alias("known")), "span-neighbours")
    low, high = F.greatest(F.lit(0), F.col("off") - F.col("left")), F.least(F.col("run") - 1, F.col("off") - length + F.col("right"))
    bounded = seen.withColumn("todo", F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<int>")))
    sure = seen.select("key", "start", F.explode("known").alias("k")).select("key", (F.col("start") + F.col("k.lo")).alias("start"), (F.col("start") + F.col("k.hi") + length).alias("stop"))
    maybe = bounded.withColumn("todo", F.filter("todo", lambda w: ~F.exists("known", lambda k: w.between(k["lo"], k["hi"])))).where(F.size("todo") > 0)
    if maybe.isEmpty():
        return sure
    raw = entries.select(*place, "raw")
    near = bounded.join(maybe.select("mini").distinct(), "mini", "left_semi").join(raw, place)
    again = _digests(near, length, True).groupBy("w").agg(F.sum("n").alias("n")).where("n > 1").select("w")
    found = _digests(maybe.join(raw, place), length, False).join(again, "w")
    return sure.unionByName(found.select("key", "start", (F.col("start") + length).alias("stop")))


def repeated_spans(rows: DataFrame, length: int) -> DataFrame:
    """``key, cuts ARRAY<STRUCT<start, stop>>``: what :func:`remove_repeats` takes out, in bytes."""
    every = stored(span_table(rows, length), "minimizer-spans")
    met = stored(every.groupBy("mini").agg(F.sum("n").alias("total")).where("total > 1").select("mini"), "minimizer-met")  # stored: next to counting, a join's large partitions are not split
    table = stored(every.join(met, "mini", "left_semi"), "minimizer-meetings")  # most spans are alone with their minimizer and go no further
    discard(every)
    discard(met)
    known = stored(table.groupBy("mini", "d1", "d2").agg(F.sum("n").alias("n"), F.min(F.struct("key", "start", "run", "off")).alias("first")), "minimizer-contents")
    groups = stored(known.groupBy("mini").agg(F.count("*").alias("contents")).where("contents > 1"), "minimizer-groups")
    alone = F.array(F.struct("start", (F.col("start") + F.col("run") + (length - 1)).cast("int").alias("stop")))
    repeated = table.join(known.where("n > 1").select("mini", "d1", "d2"), ["mini", "d1", "d2"])
    whole = repeated.select("key", F.explode(F.coalesce("cuts", alone)).alias("c")).select("key", "c.start", "c.stop")
    chosen = known.join(groups, "mini").select("mini", "contents", "first.*")
    wanted = chosen.groupBy("key").agg(F.collect_list(F.struct("mini", "start", "run", "off", "contents")).alias("spans"))
    texts = rows.where(F.octet_length("text") >= length).select("key", F.encode("text", "utf-8").alias("raw"))
    fetched = texts.join(wanted, "key")
    bytes_of = F.substring("raw", F.col("s.start") + 1, F.col("s.run") + (length - 1))
    entries = fetched.select("key", "raw", F.explode("spans").alias("s")).select("s.mini", "key", "s.start", "s.run", "s.off", "s.contents", bytes_of.alias("raw"))
    entries = stored(entries, "span-bytes")
    found = whole.unionByName(_index(entries.where(F.col("contents") <= HOT), length)).unionByName(_large_groups(entries.where(F.col("contents") > HOT), length))
    return found.groupBy("key").agg(F.collect_set(F.struct("start", "stop")).alias("cuts"))


def cut(raw: bytes, cuts: list[tuple[int, int]]) -> tuple[bytes, int, int]:
    """The bytes that remain, the number removed and the number of maximal removed runs."""
    kept, at, n_spans, removed, end = [], 0, 0, 0, -1
    for a, b in sorted(cuts):
        if a > end:
            n_spans += 1
            kept.append(raw[at:a])
            removed += b - a
        elif b > end:
            removed += b - end
        end = max(end, b)
        at = end
    kept.append(raw[at:])
    return b"".join(kept), removed, n_spans


def without_cuts(rows: DataFrame, cuts: DataFrame, with_bytes: bool = False, with_text: bool = False) -> DataFrame:
    """What is left of ``rows`` (:func:`keyed`) without ``cuts``; ``kept`` are the bytes, ``kept_text`` the same as text, with a mark for a character that was cut through."""
    joined = rows.join(cuts, "key", "left").select("doc_id", "text", "cuts")
    names = ["n_bytes", "n_removed", "n_spans", "kept_sha256", *["kept"] * with_bytes, *["kept_text"] * with_text]
    kinds = {"n_bytes": pa.int64(), "n_removed": pa.int64(), "n_spans": pa.int64(), "kept_sha256": pa.string(), "kept": pa.binary(), "kept_text": pa.string()}

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            out: dict[str, list] = {n: [] for n in names}
            for text, found in zip(b.column("text").to_pylist(), b.column("cuts").to_pylist()):
                raw = text.encode()
                kept, removed, n = cut(raw, [(c["start"], c["stop"]) for c in found or ()])
                values = {"n_bytes": len(raw), "n_removed": removed, "n_spans": n, "kept_sha256": hashlib.sha256(kept).hexdigest(), "kept": kept, "kept_text": kept.decode(errors="replace") if with_text else ""}
                for k in names:
                    out[k].append(values[k])
            return {"doc_id": b.column("doc_id")} | {k: pa.array(c, kinds[k]) for k, c in out.items()}

        return batch

    kind = rows.schema["doc_id"].dataType.simpleString()
    sql = {"kept": "binary", "kept_sha256": "string", "kept_text": "string"}
    return map_arrow(joined, f"doc_id {kind}, " + ", ".join(f"{k} {sql.get(k, 'bigint')}" for k in names), make)


def remove_repeats(docs: DataFrame, length: int = 400, id_col: str = "doc_id", text_col: str = "text", with_bytes: bool = False, with_text: bool = False) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` and, if asked for, what remains as bytes ``kept`` or as ``kept_text``."""
    rows = keyed(docs, id_col, text_col)
    return without_cuts(rows, repeated_spans(rows, length), with_bytes, with_text)


# --- an index that batches are added to ----------------------------------------------------------


def span_entries(rows: DataFrame, length: int) -> DataFrame:
    """``mini, key, start, run, off, raw``: every span with its bytes."""

    def make():
        def batch(b: pa.RecordBatch) -> dict:
            out: list[tuple] = []
            for key, text in zip(b.column("key").to_pylist(), b.column("text").to_pylist()):
                raw = text.encode()
                out += [(mini, key, s, r, off, raw[s : s + r + length - 1]) for mini, s, r, off in spans(raw, length)]
            kinds = {"mini": pa.int64(), "key": pa.string(), "start": pa.int32(), "run": pa.int32(), "off": pa.int32(), "raw": pa.binary()}
            return {k: pa.array(c, t) for (k, t), c in zip(kinds.items(), list(zip(*out)) or [()] * 6)}

        return batch

    long = rows.where(F.octet_length("text") >= length).select("key", "text")
    return map_arrow(long, "mini bigint, key string, start int, run int, off int, raw binary", make)


class StoredFamily:
    """The logarithmic family as tables below ``root``, for corpora that grow batch by batch.

    A level holds the spans of its batches in the order of minimizer and bytes, a
    suffix array taken at the minimizers. ``add`` sorts a batch's spans, scans
    them against themselves and against the entries of each level with the same minimizers, and
    merges levels of equal rank, so a span is rewritten a logarithmic number of times. The list of
    levels is written last: a batch that fails leaves the family as it was.
    """

    def __init__(self, spark: SparkSession, root: str, length: int = 400):
        self.spark, self.root, self.length = spark, root.rstrip("/"), length

    def levels(self) -> list[tuple[int, str]]:
        """(rank, table) of the levels, ranks falling."""
        versions = self._versions()
        if not versions:
            return []
        rows = self.spark.read.schema("rank int, path string").json(f"{self.root}/levels-{versions[-1]}").collect()
        return sorted(((r.rank, r.path) for r in rows), reverse=True)

    def _versions(self) -> list[int]:
        done = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.root}/levels-*/_SUCCESS")
        found = done.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).globStatus(done) or ()
        return sorted(int(f.getPath().getParent().getName().removeprefix("levels-")) for f in found)

    def _write(self, entries: DataFrame) -> str:
        path = f"{self.root}/level-{uuid.uuid4().hex}"
        parts = max(1, int(self.spark.conf.get("spark.sql.shuffle.partitions")))
        entries.repartitionByRange(parts, "mini", "raw").sortWithinPartitions("mini", "raw").write.parquet(path)
        return path

    def _repeats(self, entries: DataFrame) -> DataFrame:
        """Repeated windows among entries whose minimizer occurs more than once."""
        groups = entries.groupBy("mini").agg(F.count("*").alias("contents")).where("contents > 1")
        met = stored(entries.join(groups, "mini"), "family-entries")
        small = _index(met.where(F.col("contents") <= HOT), self.length)
        return small.unionByName(_large_groups(met.where(F.col("contents") > HOT), self.length))

    def add(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """``key, start, stop``: what the batch makes repeat, in its own documents and in those before; keys as of :func:`keyed`."""
        read = self.spark.read.parquet
        levels, version = self.levels(), (self._versions() or [-1])[-1] + 1
        rank, path = 0, self._write(span_entries(keyed(docs, id_col, text_col), self.length))
        new = read(path)
        found, minis = self._repeats(new), new.select("mini").distinct()
        for _, old in levels:
            found = found.unionByName(self._repeats(new.unionByName(read(old).join(minis, "mini", "left_semi"))))
        found = stored(found.distinct(), "family-cuts")
        while levels and levels[-1][0] == rank:
            _, old = levels.pop()
            path = self._write(read(path).unionByName(read(old)))
            rank += 1
        self.spark.createDataFrame([*levels, (rank, path)], "rank int, path string").coalesce(1).write.json(f"{self.root}/levels-{version}")
        return found
