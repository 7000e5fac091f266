"""Operators against brute force, and on awkward tables: nulls, empty and very long texts, repeats, clashing columns, no rows."""

import hashlib
import itertools
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from coldom.llm import bpe, media, mixing, multi_index, prefix_tokens, quality, queries, secret_scan, simhash, suffix_dedup, toxicity, trees

tokenizers = pytest.importorskip("tokenizers")
PATH = queries.tokenizer_path()
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, score double, key string, bits bigint, x array<double>, word string"


def frame(spark, texts, ids=None):
    rows = [(i if ids is None else ids[i], t, "en", "s", None if t is None else len(t), 0.5, "k", 7, [1.0], "w") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


def prose(seed, n):
    r = random.Random(seed)
    return " ".join("".join(r.choice(["th", "er", "on", "an", "ing", "ou"]) for _ in range(r.randrange(1, 5))) for _ in range(n))


AWKWARD = [None, "", " \n\t ", "a", "A a", prose(1, 300), prose(1, 300), prose(2, 12_000), "ünïcödé 中文 🙂 'S '!! <|endoftext|> x", "\x00\x1f", "x" * 5000, "thing " * 400]


@pytest.fixture(scope="module")
def awkward(spark):
    return frame(spark, AWKWARD, [*range(len(AWKWARD) - 1), None]).cache()


@pytest.fixture(scope="module")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


# --- tokens --------------------------------------------------------------------------------------


def test_bpe_matches_the_library(spark, awkward):
    lib = tokenizers.Tokenizer.from_file(PATH)
    rows = bpe.encode_documents(awkward, PATH).collect()
    assert len(rows) == len(AWKWARD)
    want = [lib.encode(t or "", add_special_tokens=False).ids for t in AWKWARD]
    assert sorted(map(str, (r.ids for r in rows))) == sorted(map(str, want))
    digests = {(r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.encoded_digests(awkward, PATH).collect()}
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    assert digests == {(len(i), sha(" ".join(map(str, i))), sha(lib.decode(i, skip_special_tokens=False))) for i in want}


def test_bpe_holds_few_ids_at_a_time(awkward, monkeypatch):
    """A batch of many rows leaves in parts, each of about a megabyte of text, in order and whole."""
    monkeypatch.setattr(type(awkward), "mapInArrow", lambda self, run, schema: run)
    run = bpe.encode_documents(awkward, PATH)
    texts = [*AWKWARD[1:], *["some words " * 30_000] * 6, "y " * 800_000, "", "end"]
    rows = pa.RecordBatch.from_pydict({"doc_id": list(range(len(texts))), "text": texts})
    out = list(run(iter([rows, rows.slice(0, 0)])))
    assert [i for b in out for i in b.column("doc_id").to_pylist()] == list(range(len(texts)))
    assert all(b.num_rows == 1 or sum(len(texts[i].encode()) for i in b.column("doc_id").to_pylist()) <= 1 << 20 for b in out) and len(out) > 3
    lib = tokenizers.Tokenizer.from_file(PATH)
    assert [x for b in out for x in b.column("ids").to_pylist()] == [lib.encode(t, add_special_tokens=False).ids for t in texts]


def test_heap_and_scan_agree():
    one = bpe.WordBpe(PATH)
    r = random.Random(3)
    for n in (1, 2, 30, 95, 200):
        raw = "".join(r.choice("etaoinshr") for _ in range(n)).encode()
        parts = [one.inner[b] for b in raw[:-1]] + [one.final[raw[-1]]]
        assert one._by_scan(list(parts)) == one._by_heap(list(parts))


def test_prefix_counts(spark, awkward):
    lib = tokenizers.Tokenizer.from_file(PATH)
    counter = prefix_tokens.PrefixCounter(bpe.WordBpe(PATH))
    count = lambda s: len(lib.encode(s, add_special_tokens=False).ids)
    for word in ("thnttionwhering", "abcabcabc", "q"):
        assert counter.prefixes(word) == [count(word[:i]) for i in range(1, len(word) + 1)]
    table = counter.table("the thing thonwhering 12 x")
    k, n = table.fit(4)
    assert n <= 4 and table.count(k) == n == count(" ".join(table.words[:k])) and table.count(k + 1) > 4
    spans = table.windows(3)
    assert spans[0][0] == 0 and spans[-1][1] == len(table.words) and all(a[1] == b[0] for a, b in itertools.pairwise(spans))
    got = sorted((r.n_bytes, r.n_tokens, r.over_limit) for r in prefix_tokens.token_counts(awkward, PATH).collect())
    assert got == sorted((len((t or "").encode()), count(t or ""), count(t or "") > 2048) for t in AWKWARD)


def test_every_code_point_encodes_as_in_the_library():
    lib, own = tokenizers.Tokenizer.from_file(PATH), bpe.WordBpe(PATH)
    points = [chr(c) for c in range(1, 0x110000) if not 0xD800 <= c < 0xE000]
    texts = [" ".join(f"x{c}{c}x{c}" for c in points[i : i + 1024]) for i in range(0, len(points), 1024)]
    for text, want in zip(texts, lib.encode_batch(texts, add_special_tokens=False)):
        assert own.encode(text) == want.ids, hex(ord(text[1]))


def test_prefixes_of_special_strings(spark):
    lib, counter = tokenizers.Tokenizer.from_file(PATH), prefix_tokens.PrefixCounter(bpe.WordBpe(PATH))
    count = lambda s: len(lib.encode(s, add_special_tokens=False).ids)
    texts = [lead + special for lead in ("", "abc ", "abc", "abc!", "é.", "x <|", "a<|endoftext|>", "\x1f") for special in counter.bpe.special]
    for text in texts:
        table = counter.table(text)
        k, special = len(table.words) - 1, table.words[-1]
        assert [table.count(k, i) for i in range(1, len(special) + 1)] == [count(text[: len(text) - len(special) + i]) for i in range(1, len(special) + 1)], text
    stored = prefix_tokens.stored_prefixes(frame(spark, [*texts, None, "the thing thonwhering"]), PATH)
    answers = {r.doc_id: r for r in prefix_tokens.budget_answers(stored, 3).collect()}
    for r in stored.collect():
        table = counter.table(texts[r.doc_id] if r.doc_id < len(texts) else "" if r.doc_id == len(texts) else "the thing thonwhering")
        assert (r.totals, r.inner) == (table.totals, [table.inner(k) for k in range(len(table.words))])
        a = answers[r.doc_id]
        assert (a.fit_words, a.fit_tokens) == table.fit(3) and a.all_fits == (table.n_tokens <= 3)
        assert not a.fit_bytes or table.count(a.fit_words, a.fit_bytes) <= 3


# --- duplicates ----------------------------------------------------------------------------------


def brute_removed(texts, length):
    raws = [(t or "").encode() for t in texts]
    count = {}
    for raw in raws:
        for i in range(len(raw) - length + 1):
            count[raw[i : i + length]] = count.get(raw[i : i + length], 0) + 1
    out = []
    for raw in raws:
        gone = bytearray(len(raw))
        for i in range(len(raw) - length + 1):
            if count[raw[i : i + length]] > 1:
                gone[i : i + length] = b"\x01" * length
        runs = len(re.findall(rb"\x01+", bytes(gone)))
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        out.append((len(raw), sum(gone), runs, hashlib.sha256(kept).hexdigest()))
    return out


def test_suffix_dedup_against_brute_force(spark, monkeypatch):
    r = random.Random(5)
    shared, passage = prose(9, 60), prose(10, 40)
    texts = [prose(20 + i, 30) + (shared if i % 2 else "") + prose(60 + i, 20) + passage * (i % 3) for i in range(14)]
    texts += [texts[0], texts[3][:150] + "é" + texts[3][150:], None, "", "ab" * 300, "x" * 120, prose(99, 4)]
    r.shuffle(texts)
    for hot in (256, 3):  # also by the way for large groups
        monkeypatch.setattr(suffix_dedup, "HOT", hot)
        rows = suffix_dedup.remove_repeats(frame(spark, texts), 80).orderBy("doc_id").collect()
        assert [(x.n_bytes, x.n_removed, x.n_spans, x.kept_sha256) for x in rows] == brute_removed(texts, 80)


def test_suffix_dedup_on_awkward_rows(spark, awkward, nothing):
    rows = suffix_dedup.remove_repeats(awkward).collect()
    assert sorted((x.n_bytes, x.n_removed, x.n_spans, x.kept_sha256) for x in rows) == sorted(brute_removed(AWKWARD, 400))
    assert suffix_dedup.remove_repeats(nothing).count() == 0
    same = frame(spark, [prose(4, 200)] * 2, [5, 5])  # one id twice
    assert [r.n_removed == r.n_bytes for r in suffix_dedup.remove_repeats(same).collect()] == [True, True]


def test_stored_family_in_batches(spark, tmp_path, monkeypatch):
    r = random.Random(6)
    passage = prose(11, 40)
    texts = [prose(200 + i, 25) + (passage if r.random() < 0.5 else "") + prose(300 + i, 20) for i in range(16)]
    texts += [texts[2], None, "", "ab" * 200, texts[5][:120]]
    docs = frame(spark, texts)
    for hot in (256, 3):
        monkeypatch.setattr(suffix_dedup, "HOT", hot)
        family, found = suffix_dedup.StoredFamily(spark, f"file://{tmp_path}/family-{hot}", 80), None
        for k, ranks in enumerate([[0], [1], [1, 0], [2]]):
            cuts = family.add(docs.where(F.col("doc_id") % 4 == k))
            found = cuts if found is None else found.unionByName(cuts)
            assert [rank for rank, _ in family.levels()] == ranks
        both = found.groupBy("key").agg(F.collect_set(F.struct("start", "stop")).alias("cuts"))
        rows = suffix_dedup.without_cuts(suffix_dedup.keyed(docs, "doc_id", "text"), both).orderBy("doc_id").collect()
        assert [(x.n_bytes, x.n_removed, x.n_spans, x.kept_sha256) for x in rows] == brute_removed(texts, 80)


def test_every_planted_passage_of_four_hundred_bytes_goes(spark):
    """Passages of over 50 words that documents share: the bytes of every one that has 400 go, shorter ones stay by contract."""
    docs = queries.table(spark, "/root/testdata/sf0.01", "documents").select("doc_id", "text").collect()
    words = {r.doc_id: (r.text or "").split(" ") for r in docs}
    runs = {}
    for i, w in words.items():
        for k in range(len(w) - 50):
            runs.setdefault(hash(tuple(w[k : k + 51])), set()).add(i)
    shared = {i for s in runs.values() if len(s) > 1 for i in s}
    count, raws = {}, {r.doc_id: (r.text or "").encode() for r in docs}
    for raw in raws.values():
        for k in range(len(raw) - 399):
            h = hash(raw[k : k + 400])
            count[h] = count.get(h, 0) + 1
    long = {i for i, raw in raws.items() if any(count[hash(raw[k : k + 400])] > 1 for k in range(len(raw) - 399))}
    found = {r.doc_id: r for r in queries.op4_suffix_family_dedup(spark, "/root/testdata/sf0.01").collect()}
    assert {i for i, r in found.items() if r.repeats} == long and len(shared & long) > 0.8 * len(shared)
    assert all((r.n_removed == 0) == (r.kept_text == (raws[i].decode())) for i, r in found.items())


def test_pieces_of_long_texts_overlap(monkeypatch):
    raw = prose(7, 4000).encode()
    whole = [w for _, s, n, _ in suffix_dedup.spans(raw, 100) for w in range(s, s + n)]
    monkeypatch.setattr(suffix_dedup, "PIECE", 1000)
    cut = [w for _, s, n, _ in suffix_dedup.spans(raw, 100) for w in range(s, s + n)]
    assert whole == cut == list(range(len(raw) - 99))


def test_suffix_family_levels():
    family = suffix_dedup.SuffixFamily(3)
    for k, raw in enumerate((b"abcdef", b"xbcdyy", b"defabc", b"qqqqqq")):
        family.add([(10 * k, raw, 4)])
    assert sorted(family.hits().tolist()) == sorted([0, 1, 3, 11, 20, 23, 30, 31, 32, 33])
    assert [level.rank for level in family.levels] == [2]


def test_covering_masks_cover_every_choice():
    masks = simhash.covering_masks(3)
    assert len(masks) == 15
    for bits in itertools.combinations(range(0, 64, 3), 3):
        flip = sum(1 << b for b in bits)
        assert any(not m & flip for m in masks)


def brute_fingerprint(text, n=3):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", low)
    if not w:
        return 0
    shingles = [" ".join(w[i : i + n]) for i in range(len(w) - n + 1)] if len(w) >= n else [" ".join(w)]
    h = [xxhash.xxh64(s.encode(), seed=42).intdigest() for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def classes_of(ids, marks, linked):
    out = {}
    for i in ids:
        seen, todo = {i}, [i]
        while todo:
            a = todo.pop()
            for b in ids:
                if b not in seen and linked(marks[a], marks[b]):
                    seen.add(b)
                    todo.append(b)
        out[i] = min(seen)
    return out


def test_simhash_against_brute_force(spark, nothing):
    base = prose(1, 500).split()
    texts = [" ".join(base[:k] + ["new"] + base[k:]) for k in range(0, 500, 25)] + [prose(i, 80) for i in range(30)] + AWKWARD
    rows = simhash.near_duplicates(frame(spark, texts)).collect()
    marks = {i: brute_fingerprint(t) for i, t in enumerate(texts)}
    assert {r.doc_id: r.fingerprint for r in rows} == {i: f"{m:016x}" for i, m in marks.items()}
    assert {r.doc_id: r.component_id for r in rows} == classes_of(list(marks), marks, lambda a, b: (a ^ b).bit_count() <= 3)
    assert simhash.near_duplicates(nothing).count() == 0


def test_forest_connects_large_buckets(monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK", 8)
    r = np.random.default_rng(2)
    values = np.unique(r.integers(0, 1 << 12, 120).astype(np.uint64))
    linked = {frozenset(e) for e in simhash.forest(values, tuple(range(12)), 3)}
    ids = [int(v) for v in values]
    want = classes_of(ids, {i: i for i in ids}, lambda a, b: (a ^ b).bit_count() <= 3)
    assert classes_of(ids, {i: i for i in ids}, lambda a, b: frozenset((a, b)) in linked) == want


def test_near_copies_by_similarity(spark, nothing):
    base = prose(5, 400).split()
    near = [w if i % 90 else "changed" for i, w in enumerate(base)]
    texts = [" ".join(base), " ".join(near), prose(6, 400), None, "", " ".join(base), prose(7, 3)]
    rows = {r.doc_id: r.component_id for r in simhash.near_copy_classes(frame(spark, texts)).collect()}
    assert rows == {0: 0, 1: 0, 2: 2, 3: 3, 4: 3, 5: 0, 6: 6}
    assert simhash.near_copy_classes(nothing).count() == 0


def brute_classes(texts, words=5, similarity=0.8):
    """Class of each text by all pairs that share a shingle."""
    sets = [set(simhash.shingle_set(t or "", words).tolist()) for t in texts]
    holders = {}
    for i, s in enumerate(sets):
        for h in s:
            holders.setdefault(h, []).append(i)
    label = list(range(len(texts)))

    def root(i):
        while label[i] != i:
            i = label[i]
        return i

    first = {}
    for i, t in enumerate(texts):
        label[root(i)] = root(first.setdefault(t or "", i))
    for i, s in enumerate(sets):
        for j in {j for h in s for j in holders[h] if j < i}:
            if root(i) != root(j) and len(s & sets[j]) >= similarity * len(s | sets[j]):
                label[root(i)] = root(j)
    return [root(i) for i in range(len(texts))]


def test_near_copies_against_brute_force(spark):
    """At least 99 of 100 links between different texts are found, and none is made up."""
    docs = queries.table(spark, "/root/testdata/sf0.01", "documents")
    base = prose(77, 300).split()
    variants = [" ".join(w if random.Random(k * 1000 + i).random() > 0.01 * (k % 4) else "other" for i, w in enumerate(base)) for k in range(120)]
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()] + [(100_000 + k, t) for k, t in enumerate(variants)]
    got = {r.doc_id: r.component_id for r in simhash.near_copy_classes(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    want = brute_classes([t for _, t in rows])
    whole = {}
    for (i, _), c in zip(rows, want):
        whole.setdefault(got[i], set()).add(c)
    assert all(len(c) == 1 for c in whole.values())
    links = len({t or "" for _, t in rows}) - len(set(want))
    assert len(set(got.values())) - len(set(want)) <= 0.01 * links


def test_borderline_near_copies_lose_no_link(spark):
    base = prose(77, 300).split()
    texts = [" ".join(w if random.Random(k * 1000 + i).random() > 0.01 * (k % 4) else "other" for i, w in enumerate(base)) for k in range(120)]
    got = {r.doc_id: r.component_id for r in simhash.near_copy_classes(frame(spark, texts)).collect()}
    want = brute_classes(texts)
    assert len({(got[i], c) for i, c in enumerate(want)}) == len(set(want)) == len(set(got.values()))


def test_loose_copies_are_not_compared_over_and_over(spark, monkeypatch):
    """A group of loose copies, most pairs of them below the similarity: its links are found, and few pairs are read that are none."""
    base = prose(79, 300).split()
    texts = [" ".join(w if random.Random(k * 1000 + i).random() > (0.006, 0.02, 0.026)[k % 3] else f"o{k}" for i, w in enumerate(base)) for k in range(150)]
    read, real = [], simhash.confirmed

    def counted(pairs, *more):
        out = real(pairs, *more)
        read.append((pairs.count(), out.count()))
        return out

    monkeypatch.setattr(simhash, "confirmed", counted)
    got = {r.doc_id: r.component_id for r in simhash.near_copy_classes(frame(spark, texts)).collect()}
    want = brute_classes(texts)
    assert len({(got[i], c) for i, c in enumerate(want)}) == len(set(want)) == len(set(got.values()))
    assert sum(n - m for n, m in read) < 14 * len(texts), read


def test_links_that_bits_or_keys_miss_are_found(spark, monkeypatch):
    """Near copies farther apart in bits than looked at, or without a key in common."""
    words = [f"w5257x{i}" for i in range(32)]
    texts = [" ".join(words), " ".join([*words[:-3], "q", *words[-2:]]), prose(81, 60), prose(82, 60)]
    x, y = (simhash.shingle_set(t, 5) for t in texts[:2])
    apart = sum((a ^ b).bit_count() for a, b in zip(simhash.wide_fingerprint(x), simhash.wide_fingerprint(y)))
    assert simhash.set_similarity(x, y) >= 0.8 and apart > 32
    assert {r.doc_id: r.component_id for r in simhash.near_copy_classes(frame(spark, texts)).collect()} == {0: 0, 1: 0, 2: 2, 3: 3}
    base = prose(83, 300).split()
    texts = [" ".join(w if random.Random(k * 1000 + i).random() > 0.01 * (k % 4) else "other" for i, w in enumerate(base)) for k in range(90)]
    monkeypatch.setattr(simhash, "close_pairs", lambda nodes, *_: nodes.selectExpr("node AS src", "node AS dst").limit(0))
    got = {r.doc_id: r.component_id for r in simhash.near_copy_classes(frame(spark, texts)).collect()}
    want = brute_classes(texts)
    assert len({(got[i], c) for i, c in enumerate(want)}) == len(set(want)) == len(set(got.values()))


@pytest.mark.parametrize("rare", [4, 64])
def test_exact_join_leaves_no_pair_out(spark, monkeypatch, rare):
    monkeypatch.setattr(simhash, "RARE", rare)
    base, line = [prose(84, 120).split(), prose(85, 16).split()], prose(86, 30)
    texts = ["", " ", "one", "ONE", "one two"] + [prose(400 + k, 5 + k) + " " + line for k in range(40)]
    texts += [" ".join(w if random.Random(k * 999 + i).random() > 0.01 * (k % 4) else f"o{k}" for i, w in enumerate(base[k % 2])) for k in range(60)]
    nodes = simhash.with_nodes(frame(spark, texts), "doc_id", "text")
    rows = nodes.select("node", "text")
    firsts = simhash.first_shingles(rows, 5, 0.8, simhash.frequent_slots(rows, 5, 0.8))
    for label in ("node", "CAST(pmod(node, 3) AS bigint)"):
        classes = rows.selectExpr("node", f"{label} AS component").distinct()
        found = {(r.src, r.dst) for r in simhash.remaining_pairs(firsts, classes, 0.8).collect()}
        known = {r.node: (simhash.shingle_set(r.text, 5), r.node if label == "node" else r.node % 3) for r in rows.collect()}
        want = {(a, b) for a in known for b in known if a < b and known[a][1] != known[b][1] and simhash.set_similarity(known[a][0], known[b][0]) >= 0.8}
        assert want and want <= found and len(found) < 0.05 * len(known) ** 2


def test_sketches_tell_the_similarity():
    r = np.random.default_rng(4)
    pool = r.integers(0, 1 << 63, 3000, dtype=np.uint64) * np.uint64(2)
    for both, alone in ((800, 100), (600, 200), (0, 500)):
        x, y = np.unique(pool[: both + alone]), np.unique(np.concatenate([pool[:both], pool[1500 : 1500 + alone]]))
        differ = np.bitwise_count(simhash.sketch(x) ^ simhash.sketch(y)).sum() / (64 * simhash.WORDS)
        assert abs((1 - 2 * differ) - simhash.set_similarity(x, y)) < 0.1
    assert len(simhash.sketch(np.zeros(0, np.uint64))) == simhash.WORDS


def test_chunks_of_large_buckets(spark, monkeypatch):
    base = prose(78, 200).split()
    texts = [" ".join([*base[: k % 200], f"n{k}", *base[k % 200 :]]) for k in range(150)] + [prose(300 + k, 60) for k in range(30)]
    whole = {r.doc_id: r.component_id for r in simhash.near_copy_classes(frame(spark, texts)).collect()}
    monkeypatch.setattr(simhash, "CHUNK", 16)
    assert {r.doc_id: r.component_id for r in simhash.near_copy_classes(frame(spark, texts)).collect()} == whole == {i: 0 if i < 150 else i for i in range(180)}


def test_one_of_each_keeps_rows_apart(spark):
    near = prose(5, 400)
    rows = [(7, near, "a"), (3, near + " more", "b"), (None, near, "c"), (9, prose(6, 80), "d"), (9, prose(8, 80), "e"), (9, prose(8, 80), "e"), (None, None, "f"), (4, "", "g"), (None, prose(9, 50), "h")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, node string")
    kept = simhash.one_of_each(docs)
    assert kept.columns == docs.columns and sorted(r.node for r in kept.collect()) == ["b", "d", "e", "g", "h"]
    named = spark.createDataFrame([("x", near), ("y", near + " more")], "doc_id string, text string")
    assert [r.component_id for r in simhash.near_copy_classes(named).collect()] == ["x", "x"]


# --- classifiers ---------------------------------------------------------------------------------


def test_trees():
    r = np.random.default_rng(0)
    x = r.normal(size=(3000, 5))
    y = ((x[:, 0] > 0) ^ (x[:, 3] > 0.5)).astype(float)
    model = trees.boost(x[:2000], y[:2000])
    assert ((model.probability(x[2000:]) > 0.5) == y[2000:]).mean() > 0.97
    assert trees.boost(np.zeros((0, 0)), np.zeros(0)).probability(np.zeros((2, 3))).tolist() == [0.5, 0.5]
    forest = trees.bag(x[:2000], y[:2000], depth=6)
    assert ((forest.raw(x[2000:]) > 0.5) == y[2000:]).mean() > 0.85


def fold_of(i, n):
    return zlib.crc32(str(i).encode()) % n


def junk(seed):
    return " ".join(w.upper() + "!!" for w in prose(seed, 60).split())


def test_quality(spark, awkward, nothing):
    texts = [junk(i) if i % 4 == 0 else prose(i, 80) for i in range(160)]
    labels = spark.createDataFrame([(i, int(i % 4 != 0), 0) for i in range(160)] + [(500, None, None)], "doc_id bigint, quality int, toxic int")
    rows = quality.quality_scores(frame(spark, texts), labels).collect()
    assert all(r.held_out == (fold_of(r.doc_id, 5) == 0) and r.predicted == int(r.score >= 0.3) for r in rows)
    assert all(r.predicted == int(r.doc_id % 4 != 0) for r in rows if r.held_out)
    none = quality.quality_scores(awkward, labels.where("false")).collect()
    assert len(none) == len(AWKWARD) and {r.score for r in none} == {0.5}
    assert quality.quality_scores(nothing, labels).count() == 0
    same = [(1001, junk(900), 5), (1001, prose(900, 80), 6), (None, prose(901, 80), 7), (2, None, 8)]  # ids repeat, are null, columns clash
    docs = frame(spark, texts).select("doc_id", "text", F.lit(0).alias("score")).unionByName(spark.createDataFrame(same, "doc_id bigint, text string, score int"))
    kept = quality.accepted(docs, labels)
    assert kept.columns == docs.columns and {6, 7} <= {r.score for r in kept.collect()} and 5 not in {r.score for r in kept.collect()}
    assert quality.accepted(nothing, labels).count() == 0


def test_quality_against_brute_force(spark):
    """The same trees grown and walked node by node in plain Python give the same scores; labels of the held-out fold are not used."""
    texts = [junk(i) if i % 4 == 0 else prose(i, 80) for i in range(120)]
    labels = spark.createDataFrame([(i, int(i % 4 != 0)) for i in range(120)], "doc_id bigint, quality int")
    wrong = labels.withColumn("quality", F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, 1 - F.col("quality")).otherwise(F.col("quality")))
    got = {r.doc_id: r.score for r in quality.quality_scores(frame(spark, texts), wrong).collect()}
    rows = [i for i in spark_order(spark, range(120)) if fold_of(i, 5) != 0]
    x = np.array([quality.statistics(texts[i]) for i in rows])
    model = trees.boost(x, np.array([float(i % 4 != 0) for i in rows]))
    for i in range(120):
        s, total = quality.statistics(texts[i]), model.base
        for t in range(len(model.leaf)):
            node = 0
            while node < model.feature.shape[1]:
                node = 2 * node + 1 + int(s[model.feature[t, node]] > model.threshold[t, node])
            total += model.leaf[t, node - model.feature.shape[1]]
        assert abs(got[i] - 1 / (1 + np.exp(-total))) < 1e-9


def spark_order(spark, ids):
    return [r.id for r in spark.createDataFrame([(i,) for i in ids], "id bigint").orderBy(F.xxhash64("id"), "id").collect()]


def test_restoring_and_toxicity(spark, awkward, nothing):
    bad = ["stupid", "moron", "idiot"]
    plain = lambda i: prose(i, 40)
    texts = [f"{plain(i)} {bad[i % 3]} {plain(i + 900)}" if i % 4 == 0 else plain(i) for i in range(400)]
    disguised = ["st00pid", "1d1ot", "m.o.r.o.n", "i d i o t", "stuuuupid", "$tupid!!"]
    texts += [f"{plain(2000 + k)} {w} {plain(3000 + k)}" for k, w in enumerate(disguised)]
    labels = spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i in range(400)], "doc_id bigint, quality int, toxic int")
    docs = frame(spark, texts)
    rows = {r.doc_id: r for r in toxicity.toxicity_scores(docs, labels).collect()}
    assert all(r.held_out == (fold_of(i, 4) == 2) for i, r in rows.items())
    wrong = [i for i in range(400) if rows[i].held_out and rows[i].predicted != int(i % 4 == 0)]
    assert len(wrong) <= 1
    assert sum(rows[i].predicted for i in range(400, 406)) >= 4
    restorer = toxicity.Restorer(toxicity.model_costs(toxicity.gram_counts(texts[:400])))
    assert [restorer.restore(w) for w in ("1d1ot", "m.o.r.o.n", "$tupid")] == ["idiot", "moron", "stupid"]
    assert len(toxicity.toxicity_scores(awkward, labels.where("false")).collect()) == len(AWKWARD)
    assert toxicity.toxicity_scores(nothing, labels).count() == 0


def test_disguises_at_edges_of_signs_only_and_in_pieces():
    bad = ["ass", "dumbass", "shit", "boob", "idiot", "moron", "stupid"]
    texts = [f"{prose(i, 40)} {bad[i % 7]} {prose(i + 900, 40)}" if i % 4 == 0 else prose(i, 40) for i in range(400)]
    restorer = toxicity.Restorer(toxicity.model_costs(toxicity.gram_counts(texts)))
    for token, word in {"a$$": "ass", "dumba$$,": "dumbass", "shi+": "shit", "!diot": "idiot", "@$$": "ass", "8008": "boob"}.items():
        assert restorer.word(token) == [word], token
    for line, word in {"i. d. i. o. t.": "idiot", "i d i o t.": "idiot", "i d i o t!": "idiot", "id iot": "idiot", "1d iot.": "idiot", "i d iot": "idiot", '"mor on!"': "moron", "stu pid": "stupid"}.items():
        assert restorer.apart(line.split()) == [word], line
    for token in ("idiot!", "(idiot)", "idiot,"):
        assert restorer.word(token) == ["idiot"], token
    assert restorer.word("!!!") == restorer.word("...") == restorer.apart("the thing on".split()) == []


def test_evidence_of_many_texts_is_that_of_each_token(monkeypatch):
    """Plain words are weighed together, without a look at each; all others, and hidden words, as :meth:`Restorer.word` reads them."""
    base = prose(11, 2000)
    odd = "ab cd ef a b c $h1t, s.h.i.t sch schöön ééé aaab éé àéàéàé ÿes ÷x × İstanbul ΑΣ straße x² 数学 q\x1fr \u2003 th e re!! i1 '' --- o" + "x" * 40
    texts = [base, "", odd, " " + odd + " " + base.upper(), *AWKWARD[:8], base + " a", "b c"]
    texts = [t or "" for t in texts]
    restorer = toxicity.Restorer(toxicity.model_costs(toxicity.gram_counts(texts)))
    weights = np.random.default_rng(3).random(toxicity.SPACE).astype(np.float32) * 3
    plainly = [f"{k}:{w[:k]}" for w in ("schöönes", "abcdefghij") for k in range(4, 9) if len(w) > k] + ["=schöönes", "=abcdefghij"]
    assert [*toxicity.marks("schöönes")[:-1], *toxicity.marks("abcdefghij")[:-1], toxicity.marks("schöönes")[-1], toxicity.marks("abcdefghij")[-1]] == [zlib.crc32(x.encode()) % toxicity.SPACE for x in plainly]
    want = []
    for t in texts:
        words = t.lower().split()
        found = [max((float(weights[toxicity.marks(w)].max()) for w in restorer.word(x)), default=0.0) for x in words]
        found += [float(weights[toxicity.marks(w)].max()) for w in restorer.apart(words)]
        e = np.array(found)
        row = np.zeros(toxicity.Evidence.SIZE)
        if len(e):
            row[: min(3, len(e))] = np.sort(e)[::-1][:3]
            row[3:] = e.sum(), e.mean(), (e > 1).sum(), (e > 1).mean(), (e > 2).sum(), (e > 2).mean(), len({w for w, x in zip(words, found) if x > 1}), np.log1p(len(e))
        want.append(row)
    asked, real = [], restorer.word
    monkeypatch.setattr(restorer, "word", lambda token: asked.append(token) or real(token))
    evidence = toxicity.Evidence(restorer, weights)
    assert (evidence.of(texts) == np.array(want)).all()
    assert (np.concatenate([evidence.of([t]) for t in texts]) == np.array(want)).all()
    assert not any(w.isascii() and w.isalpha() and len(w) <= toxicity.LONGEST and not re.search(r"(.)\1\1", w) for w in asked)


def test_grams_do_not_cross_words():
    counts = toxicity.gram_counts(["ab cd", "é"])
    n = toxicity.LETTERS
    assert counts[((0 * n + 0) * n + 0) * n + 3] == 1 and counts[((1 * n + 2) * n + 0) * n + 3] == 0 and counts.sum() == len("ab cd ") + len("é ")


def test_secrets(spark, awkward, nothing):
    key = "9c8b45435718dcc700c184a7e303cdc64c6a8f7f"
    texts = [f'the thing token = "{key}" and {key} again', f"commit {key} of thing", "see https://www.thing.example.com/a/b?id=123456 now", f'TOKEN = "{key.upper()}"!! x', f"secret={key}", 'password = "xxxxxxxxxxxxxxxx"', "4761598977407687 card"]
    rows = {r.doc_id: r for r in secret_scan.scan_report(frame(spark, texts)).collect()}
    assert [rows[i].n_secrets > 0 for i in range(len(texts))] == [True, False, False, True, True, False, False]
    clean = {r.doc_id: r for r in secret_scan.without_secrets(frame(spark, texts)).collect()}
    assert key not in clean[0].text and secret_scan.MARK in clean[0].text and clean[1].text == texts[1] and clean[0].n_chars == len(clean[0].text)
    got = secret_scan.scan_report(awkward).collect()
    assert len(got) == len(AWKWARD) and sum(r.n_secrets for r in got) == 0
    assert {r.text for r in secret_scan.without_secrets(awkward).collect()} == set(AWKWARD)
    assert secret_scan.scan_report(nothing).count() == 0


def test_redaction_leaves_columns_with_the_same_names(spark):
    key = "9c8b45435718dcc700c184a7e303cdc64c6a8f7f"
    docs = spark.createDataFrame([(1, f'token = "{key}"', "keepme", 5)], "doc_id bigint, text string, secrets string, secret_candidates int")
    row = secret_scan.without_secrets(docs).first()
    assert (row.secrets, row.secret_candidates) == ("keepme", 5) and key not in row.text
    with pytest.raises(ValueError):
        secret_scan.scan(docs, secret_scan.fit(secret_scan.labelled_findings(spark, 300)))


def test_secrets_inside_longer_words(spark):
    key, ghp = "9c8b45435718dcc700c184a7e303cdc64c6a8f7f", "ghp_x7Rk2mQ9ZtLw4VbN8sYc3HdJf6GpAe1UoTi5"
    held = [(f"see https://host.example.com/p?page=2&token={key} now", key), (f"run,4711,{ghp},x", ghp), (f'a {{"a":1,"token":"{key}"}} b', key), (f"x='1',password='{key}';", key)]
    clean = ["see https://www.thing.example.com/a/b?id=123456&page=12345678 now", f'{{"a":1,"commit":"{key}"}}', "at 2024-01-02T10:20:30Z, id,thing,other12,x"]
    docs = frame(spark, [t for t, _ in held] + clean)
    rows = {r.doc_id: r for r in secret_scan.scan_report(docs).collect()}
    assert [rows[i].secrets for i in range(len(rows))] == [[k] for _, k in held] + [[]] * len(clean)
    texts = {r.doc_id: r.text for r in secret_scan.without_secrets(docs).collect()}
    assert [texts[i] for i in range(len(texts))] == [t.replace(k, secret_scan.MARK) for t, k in held] + clean


def test_features_see_the_whole_value(spark):
    c = F.struct(*[F.lit(x).alias(n) for n, x in (("value", "a" * 5000 + "7" * 5000), ("before2", ""), ("before1", ""), ("after", ""), ("word", ""))])
    x = spark.range(1).select(F.array(*secret_scan.features(c)).alias("x")).first().x
    assert x[0] == 10_000 and x[1] == 0.5


def test_forest_expression_is_the_forest(spark):
    findings = secret_scan.labelled_findings(spark, 600)
    forest = secret_scan.fit(findings)
    one = F.struct(*[F.col(c) for c in ("value", "before2", "before1", "after", "word")])
    rows = findings.withColumn("c", one).withColumn("x", F.array(*secret_scan.features(F.col("c")))).select("x", "label", secret_scan.forest_score(F.col("x"), forest).alias("s")).collect()
    raw = forest.raw(np.array([r.x for r in rows]))
    assert np.allclose(raw, [r.s for r in rows]) and ((raw >= 0.5) == np.array([r.label for r in rows])).mean() > 0.97


# --- mixing, neighbours, media -------------------------------------------------------------------


def test_mixing_reaches_targets(spark, awkward, nothing):
    texts = [junk(i) if i % 3 == 0 else prose(i, 50 + i) for i in range(240)]
    docs = frame(spark, texts)
    labels = spark.createDataFrame([(i, "junk" if i % 3 == 0 else "good") for i in range(0, 240, 2)], "doc_id bigint, domain string")
    rows = mixing.mixed(docs, labels, {"good": 0.8, "junk": 0.2}, high=4.0).collect()
    p, n, rate = np.array([r.posterior for r in rows]), np.array([r.n_tokens for r in rows]), np.array([r.rate for r in rows])
    total = (n * rate) @ p
    assert abs(total[0] / total.sum() - 0.8) < 0.01 and rate.min() >= 0 and rate.max() <= 4
    assert {r.doc_id: r.n_tokens for r in rows} == {i: len(t.split()) for i, t in enumerate(texts)}
    assert all(int(r.rate) <= r.copies <= int(r.rate) + 1 for r in rows)
    kept = mixing.resampled(docs, labels, {"good": 1.0, "junk": 0.0})
    assert kept.columns == docs.columns and {r.doc_id % 3 for r in kept.collect()} >= {1, 2}
    assert mixing.mixed(awkward, labels.where("false"), {"a": 1.0, "b": 1.0}).count() == len(AWKWARD)
    assert mixing.mixed(nothing, labels, {"good": 1.0}).count() == 0
    clash = docs.select("doc_id", "text", F.lit(9).alias("copy"), F.lit("x").alias("copies"), F.lit(1.5).alias("drawn"))
    twice = mixing.resampled(clash, labels, {"good": 0.8, "junk": 0.2}, low=2.0, high=2.0)
    assert twice.columns == clash.columns and twice.count() == 2 * len(texts) and {(r.copy, r.copies, r.drawn) for r in twice.collect()} == {(9, "x", 1.5)}
    same_id = docs.withColumn("doc_id", F.lit(0).cast("bigint"))
    only = mixing.resampled(same_id, labels.where("doc_id = 0").unionByName(spark.createDataFrame([(0, "good")], labels.schema)), {"good": 1.0, "junk": 0.0})
    assert only.columns == docs.columns
    assert mixing.resampled(nothing, labels, {"good": 1.0}).count() == 0
    with pytest.raises(ValueError):
        mixing.mixed(docs, labels, {"good": -1.0})


def test_rates_against_a_plain_descent(spark):
    """Cells and passes lead where projected gradient descent over single documents leads: the targets are met."""
    r = np.random.default_rng(3)
    p = r.dirichlet([0.6, 0.6, 0.6], 400)
    n = r.integers(1, 200, 400)
    table = spark.createDataFrame([(i, int(a), b.tolist()) for i, (a, b) in enumerate(zip(n, p))], "doc_id bigint, n_tokens bigint, p array<double>").repartition(5)
    tokens, means = mixing.cells(table, 3)
    assert tokens.sum() == n.sum() and np.allclose(tokens @ means, n @ p) and len(tokens) < 400
    weights = np.array([0.45, 0.33, 0.22])
    steps, target, expected = mixing.fit_rates(table, weights, 0.0, 4.0, float(n.sum()))
    rate = mixing.rates(p, steps, 0.0, 4.0)[0]
    assert np.allclose((n * rate) @ p, expected) and np.abs(expected - target).max() < 2e-3 * target.sum()
    plain, scale = np.ones(400), np.maximum(target, 0.05 * target.sum())
    for _ in range(4000):
        plain = np.clip(plain - 1e-4 * n.mean() * p @ (((n * plain) @ p - target) / scale**2 * target.sum()), 0, 4)
    assert np.abs((n * plain) @ p - target).max() < 0.02 * target.sum()


def test_a_scarce_domain_does_not_thin_the_rest(spark, caplog):
    word = {"en": "thing other on ", "de": "ung sch erlich ", "fr": "que eau ment "}
    lang = lambda i: "de" if i % 50 == 1 else "fr" if i % 50 == 2 else "en"
    rows = [(i, f"{prose(i, 30)} {word[lang(i)] * 20}", lang(i), "s", 1) for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    labels = spark.createDataFrame([(i, 1, 0) for i in range(400)], "doc_id bigint, quality int, toxic int")
    domains = queries.domain_labels(labels, docs)
    held = mixing.resampled(docs, domains, queries.TARGETS, low=queries.PIPELINE_LOW, high=1.0)
    kept = {r.doc_id for r in held.collect()}
    assert 400 * (queries.PIPELINE_LOW - 0.06) < len(kept) < 400 and "out of reach" in caplog.text
    rate = {r.doc_id: r.rate for r in mixing.mixed(docs, domains, queries.TARGETS, low=queries.PIPELINE_LOW, high=1.0).collect()}
    assert min(rate.values()) >= queries.PIPELINE_LOW and all(rate[i] > 0.99 for i in range(400) if lang(i) != "en")


def test_lone_spans_are_left_behind(spark, monkeypatch):
    """Spans alone with their minimizer are counted once and then dropped, table and all."""
    import os

    made = {}

    def recorded(df, label):
        made[label] = stored(df, label)
        made[label, "rows"] = made[label].count()
        return made[label]

    stored = suffix_dedup.stored
    monkeypatch.setattr(suffix_dedup, "stored", recorded)
    shared = prose(900, 200)
    texts = [prose(500 + i, 400) for i in range(20)] + [f"{prose(600 + i, 60)} {shared}" for i in range(2)]
    cuts = suffix_dedup.repeated_spans(suffix_dedup.keyed(frame(spark, texts), "doc_id", "text"), 400).collect()
    assert len(cuts) == 2 and 0 < 4 * made["minimizer-meetings", "rows"] < made["minimizer-spans", "rows"]
    assert not os.path.exists(made["minimizer-spans"]._stored_at.removeprefix("file:"))


def test_periodic_texts_travel_as_few_rows(spark):
    """Text that repeats with a short period is a row for each different span, not one for each period."""
    texts = ["tea time " * 300, prose(910, 60) + " " + "tea time " * 200 + prose(911, 60), "z" * 900, "tea time " * 12, prose(912, 90), None]
    rows = suffix_dedup.span_table(suffix_dedup.keyed(frame(spark, texts), "doc_id", "text"), 80).collect()
    places = sum(len(list(suffix_dedup.spans((t or "").encode(), 80))) for t in texts)
    assert 5 * len(rows) < places
    assert sum(r.n for r in rows) == places
    assert all((r.cuts is None) == (r.n == 1) for r in rows)
    found = suffix_dedup.remove_repeats(frame(spark, texts), 80).orderBy("doc_id").collect()
    assert [(x.n_bytes, x.n_removed, x.n_spans, x.kept_sha256) for x in found] == brute_removed(texts, 80)


def test_copies_of_a_text_are_dealt_by_id(spark):
    """Whole rows of a text with a great many copies don't meet in one task; the least id, or a row without one, stays once."""
    same, other = prose(930, 40), prose(931, 40)
    rows = [(None, same)] + [(i, same) for i in range(300, 0, -1)] + [(1, same), (None, other), (None, other), (7, prose(932, 40)), (7, prose(933, 40))]
    out = simhash.one_of_each(spark.createDataFrame(rows, "doc_id bigint, text string"))
    assert sorted(((r.doc_id, r.text) for r in out.collect()), key=str) == sorted([(1, same), (None, other), (7, prose(932, 40)), (7, prose(933, 40))], key=str)
    assert re.search(r"Aggregate\(keys?=\[node, mark\]", re.sub(r"#\d+L?", "", out._jdf.queryExecution().executedPlan().toString()))


def test_equal_contexts_go_to_many_tasks(spark):
    """Spans with the same bytes before their minimizer don't meet in one task, and what they share is still found."""
    raws = [b"0123456789" + prose(920 + k, 20).encode()[:150] for k in range(400)]
    entries = spark.createDataFrame([(7, f"k{k}", 0, 71, 10, bytearray(raw)) for k, raw in enumerate(raws)], "mini bigint, key string, start int, run int, off int, raw binary")
    rows = suffix_dedup._sorted_neighbours(entries, 80, 8).select("side", "reach", F.spark_partition_id().alias("task")).where("side = 1").collect()
    assert len(rows) == 400 and {r.reach for r in rows} == {10}
    tasks = [r.task for r in rows]
    assert max(tasks.count(t) for t in set(tasks)) < 200


def test_the_pipeline_mixes_to_its_targets(spark, tmp_path):
    import corpus_pipeline

    word = {"en": "thing other on ", "de": "ung sch erlich ", "fr": "que eau ment ", "es": "cion dad ar "}
    langs = [x for x, n in (("en", 300), ("de", 60), ("fr", 50), ("es", 50)) for _ in range(n)]
    docs = spark.createDataFrame([(i, word[x] * 30, x, "s", 1) for i, x in enumerate(langs)], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    spark.createDataFrame([(i, 1, 0) for i in range(len(langs))], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = [r.lang for r in corpus_pipeline.source_mix(spark, docs, str(tmp_path)).collect()]
    weights = {k: w / sum(queries.TARGETS.values()) for k, w in queries.TARGETS.items() if w}
    assert max(abs(kept.count(k) / len(kept) - w) for k, w in weights.items()) < 0.06 and kept.count("es") > 40


def vectors(spark, rows):
    return spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int, cell int, v int")


def test_multi_index_recall_and_ties(spark):
    r = np.random.default_rng(4)
    v = r.normal(size=(900, 16)).astype(np.float32)
    v[100:160] = v[100]  # one vector many times
    rows = [(i, [float(z) for z in x], 0, 1, 2) for i, x in enumerate(v)]
    rows += [(2000, None, 0, 1, 2), (2001, [0.0] * 16, 0, 1, 2), (2002, [float("nan")] * 16, 0, 1, 2), (2003, [None] * 16, 0, 1, 2), (2004, [1.0], 0, 1, 2), (2020, [float("inf")] * 16, 0, 1, 2)]
    got = {}
    for x in multi_index.search(vectors(spark, rows), F.col("vec_id") % 20 == 0, k=10, centroids=6, share=0.6, least=50, part_rows=40).collect():
        got.setdefault(x.query_id, []).append((x.rank, x.vec_id, x.score))
    assert set(got) == set(range(0, 900, 20))
    d, hit = v.astype(float), 0
    for q, found in got.items():
        found.sort()
        assert [f[0] for f in found] == list(range(1, 11))
        assert all(a[2] > b[2] or a[2] == b[2] and a[1] < b[1] for a, b in itertools.pairwise(found))
        s = d @ d[q]
        s[q] = -np.inf
        hit += len({f[1] for f in found} & set(np.lexsort((np.arange(900), -s))[:10].tolist()))
        assert all(abs(f[2] - d[f[1]] @ d[q]) < 1e-12 for f in found)
    assert hit >= 0.9 * 10 * len(got)


def test_multi_index_small_tables(spark):
    assert multi_index.search(vectors(spark, []), F.lit(True)).count() == 0
    two = vectors(spark, [(0, [1.0, 0.0], 0, 0, 0), (7, [1.0, 1.0], 0, 0, 0)])
    assert [tuple(r) for r in multi_index.search(two, F.col("vec_id") == 0).collect()] == [(0, 1, 7, 1.0)]


def test_walk_is_in_order():
    r = np.random.default_rng(1)
    left, right, sizes = r.normal(size=7), r.normal(size=5), np.ones(35, np.int64)
    cells = multi_index.walk(left, right, sizes, 35)
    sums = [left[c // 5] + right[c % 5] for c in cells]
    assert len(set(cells)) == 35 and all(a >= b - 1e-12 for a, b in itertools.pairwise(sums))


def test_media_round_trip(spark, awkward, nothing, tmp_path):
    rows = media.media_columns(awkward).collect()
    want = {}
    for t in AWKWARD:
        raw = (t or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        want[len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:])] = hashlib.sha256(media.to_png(payload)).hexdigest()
    assert len(rows) == len(AWKWARD)
    assert {(r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32): r.media_sha256 for r in rows} == want
    root = f"file://{tmp_path}/shards"
    manifest = media.write_media(frame(spark, ["a", "a", "b" * 200]).coalesce(1), root)
    assert manifest.select("offset").distinct().count() == 2 and media.catalogue(manifest).count() == 2
    assert {(r.width, r.height, r.bit_depth) for r in media.header_columns(manifest, root).collect()} == {(64, 1, 8), (64, 4, 8)}
    import tarfile

    shard = manifest.first().shard
    with tarfile.open(f"{tmp_path}/shards/{shard}") as tar:
        names = tar.getnames()
        assert len(names) == 2 and media.from_png(tar.extractfile(names[0]).read())[:1] == b"a"
    assert media.media_columns(nothing).count() == 0


# --- registration and pipeline -------------------------------------------------------------------


def test_every_operator_is_registered():
    assert sorted(int(re.match(r"op(\d+)_", n)[1]) for n in queries.QUERIES) == list(range(1, 11))


def test_pipeline_stages_on_awkward_rows(spark, sf, awkward, nothing):
    import corpus_pipeline as p

    extra = lambda df: df.select("doc_id", "text", "lang", "source", "n_chars", F.lit("keep").alias("secrets"), F.lit(3).alias("copies"), F.lit(4).alias("score"))
    docs = extra(awkward.unionByName(awkward.where("doc_id < 3")))
    for name, stage in p.STAGES[:-1]:
        kept, none = stage(spark, docs, sf), stage(spark, extra(nothing), sf)
        assert kept.columns == docs.columns and {(r.secrets, r.copies, r.score) for r in kept.collect()} <= {("keep", 3, 4)}, name
        assert none.count() == 0, name
    assert p.STAGES[1][1](spark, docs, sf).count() == len({t for t in AWKWARD if t and t.strip(" \n\t")}) + 1  # blank texts are one
    assert p.STAGES[-1][1](spark, docs, sf).count() == docs.count()


def test_pipeline(spark, sf):
    import corpus_pipeline as p

    docs = queries.table(spark, sf, "documents")
    columns, ids = docs.columns, {r.doc_id for r in docs.select("doc_id").collect()}
    for k, (name, stage) in enumerate(p.STAGES):
        docs = stage(spark, docs, sf).cache()
        got = [r.doc_id for r in docs.select("doc_id").collect()]
        assert set(got) <= ids and len(got) == len(set(got)), name
        ids = set(got)
        if k < len(p.STAGES) - 1:
            assert docs.columns == columns, name
    lib = tokenizers.Tokenizer.from_file(PATH)
    row = docs.first()
    assert len(row.ids) == row.n_tokens and max(row.ids) < lib.get_vocab_size()


