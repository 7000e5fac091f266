"""BPE encoding and decoding for word-end vocabularies, merged over a contiguous rank array.

A word's parts lie in one list and the ranks of adjacent parts in another. The
smallest rank is found by a scan, the boundary behind it is deleted and the two
neighbouring ranks are refreshed. Words above ``LONG`` symbols, for which
repeated scans would be quadratic, go through a heap over the same parts and
give the same result.

Null text encodes as the empty text: no ids, empty decoded text. Repeated rows
give repeated results. No text is too long: work is linear in the number of
words, and the word memo is emptied whenever it reaches ``MEMO`` entries.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from coldom.llm.rows import id_text, map_arrow

NEVER = 1 << 60
LONG = 96
MEMO = 100_000
PIECE = 1 << 20  # bytes of text whose ids are held at a time

# The pieces that the word_bpe_49k pre-tokenizer keeps.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
# The same within the code points below U+0250, for the faster standard engine.
_LETTER = "a-zA-ZªµºÀ-ÖØ-öø-ɏ"
_NUMBER = "0-9²³¹¼½¾"
_SPACE = "\t-\r \x85\xa0"
PIECES_LATIN = f"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTER}]+|[{_NUMBER}]|[^{_SPACE}{_LETTER}{_NUMBER}]+"
_beyond_latin = re.compile("[^\x00-ɏ]").search
# Letters and numbers that Unicode assigned after version 16, whose classes the library uses (first, last),
# and capitals that the library lowers and Python does not yet (first, last, distance).
LATER = (
    (0x558, 0x558), (0x58B, 0x58C), (0x88F, 0x88F), (0xC5C, 0xC5C), (0xCDC, 0xCDC), (0x208F, 0x208F), (0x209D, 0x209F), (0xA7CE, 0xA7CF), (0xA7D2, 0xA7D2), (0xA7D4, 0xA7D4), (0xA7DD, 0xA7DD), (0xA7E2, 0xA7E2),
    (0xA7F1, 0xA7F1), (0xAB6C, 0xAB6D), (0x107BB, 0x107BF), (0x10940, 0x10959), (0x10EC5, 0x10EC7), (0x10ED9, 0x10EEE), (0x11B0A, 0x11B0A), (0x11DB0, 0x11DDB), (0x11DE0, 0x11DE9), (0x11DF1, 0x11DF1), (0x1246F, 0x1246F),
    (0x12475, 0x1247F), (0x12550, 0x12686), (0x16EA0, 0x16EB8), (0x16EBB, 0x16ED3), (0x16FF2, 0x16FF6), (0x187F8, 0x187FF), (0x18CD6, 0x18CDA), (0x18D09, 0x18D20), (0x18D80, 0x18DF2), (0x18E00, 0x19191),
    (0x191A0, 0x191D2), (0x1B123, 0x1B128), (0x1B168, 0x1B168), (0x1D6A6, 0x1D6A6), (0x1DF1F, 0x1DF24), (0x1DF2B, 0x1DF81), (0x1DF90, 0x1DF96), (0x1DFCD, 0x1DFFF), (0x1E6C0, 0x1E6DE), (0x1E6E0, 0x1E6E2),
    (0x1E6E4, 0x1E6E5), (0x1E6E7, 0x1E6ED), (0x1E6F0, 0x1E6F4), (0x1E6FE, 0x1E6FF), (0x2B73A, 0x2B73F), (0x2B81E, 0x2B81E), (0x2CEA2, 0x2CEAD), (0x323B0, 0x33479), (0x3D000, 0x3FC3F),
)
CAPITALS = (
    (0x1C89, 0x1C89, 1), (0xA7CB, 0xA7CB, 0x264 - 0xA7CB), (0xA7CC, 0xA7CC, 1), (0xA7CE, 0xA7CE, 1), (0xA7D2, 0xA7D2, 1), (0xA7D4, 0xA7D4, 1), (0xA7DA, 0xA7DA, 1), (0xA7DC, 0xA7DC, 0x19B - 0xA7DC),
    (0x10D50, 0x10D65, 0x20), (0x16EA0, 0x16EB8, 0x1B),
)
_LATER_SET = "".join(f"{chr(a)}-{chr(b)}" for a, b in LATER)
_LOWER = {c: c + d for a, b, d in CAPITALS for c in range(a, b + 1)}
_newer = re.compile(f"[{_LATER_SET}{''.join(map(chr, _LOWER))}]").search
PIECES_NEWER = rf"'s|'t|'re|'ve|'m|'ll|'d|[\p{{L}}--[{_LATER_SET}]]+|[\p{{N}}--[{_LATER_SET}]]|(?:[^\s\p{{L}}\p{{N}}]|[{_LATER_SET}])+"


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: itself if visible, else the next one from U+0100."""
    visible = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(0x100, 0x200))
    return [chr(b) if b in visible else chr(next(spare)) for b in range(256)]


class WordBpe:
    """Vocabulary, merge table and word memo of one tokenizer file."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.end = model["end_of_word_suffix"] or ""
        self.vocab: dict[str, int] = dict(model["vocab"])
        self.special: dict[str, int] = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.token = {i: t for t, i in {**self.vocab, **self.special}.items()}
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, (a, b) in enumerate(model["merges"]):
            pair = self.vocab[a], self.vocab[b]
            if pair not in self.merge:
                self.merge[pair] = rank, self.vocab[a + b]
        self.alphabet = byte_alphabet()
        self.inner = [self.vocab[c] for c in self.alphabet]
        self.final = [self.vocab[c + self.end] for c in self.alphabet]
        self._split_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")").split
        self._pieces = regex.compile(PIECES).findall
        self._pieces_newer = regex.compile(PIECES_NEWER, regex.V1).findall
        self._pieces_latin = re.compile(PIECES_LATIN).findall
        self._memo: dict[str, tuple[int, str, str]] = {}

    def pieces(self, text: str) -> list[str]:
        """Words of a text without special strings, after NFC, lower case and removal of white space."""
        if text.isascii():
            return self._pieces_latin(text.lower())
        text = unicodedata.normalize("NFC", text)
        newer = _newer(text)
        if newer:
            text = text.translate(_LOWER)
        text = text.replace("Σ", "σ").lower()  # case mapping looks at single characters: no final sigma
        return (self._pieces_newer if newer else self._pieces if _beyond_latin(text) else self._pieces_latin)(text)

    def segments(self, text: str) -> list[tuple[bool, str]]:
        """(is special, string) parts of a text."""
        if "<|" not in text:
            return [(False, text)] if text else []
        return [(bool(i % 2), s) for i, s in enumerate(self._split_special(text)) if s]

    def encode_word(self, word: str) -> list[int]:
        raw = word.encode()
        parts = [self.inner[b] for b in raw]
        parts[-1] = self.final[raw[-1]]
        return self.merged(parts)

    def merged(self, parts: list[int]) -> list[int]:
        return self._by_heap(parts) if len(parts) > LONG else self._by_scan(parts)

    def _by_scan(self, parts: list[int]) -> list[int]:
        get = self.merge.get
        ranks = [m[0] if (m := get(pair)) else NEVER for pair in zip(parts, parts[1:])]
        while ranks:
            least = min(ranks)
            if least == NEVER:
                break
            i = ranks.index(least)
            parts[i] = get((parts[i], parts[i + 1]))[1]
            del parts[i + 1], ranks[i]
            if i:
                ranks[i - 1] = m[0] if (m := get((parts[i - 1], parts[i]))) else NEVER
            if i < len(ranks):
                ranks[i] = m[0] if (m := get((parts[i], parts[i + 1]))) else NEVER
        return parts

    def _by_heap(self, parts: list[int]) -> list[int]:
        get, n = self.merge.get, len(parts)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        queue = [(m[0], i, parts[i], parts[i + 1]) for i in range(n - 1) if (m := get((parts[i], parts[i + 1])))]
        heapq.heapify(queue)
        while queue:
            _, i, a, b = heapq.heappop(queue)
            j = after[i]
            if parts[i] != a or j >= n or parts[j] != b:
                continue
            parts[i], parts[j] = get((a, b))[1], -1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
            for x, y in ((before[i], i), (i, k)):
                if x >= 0 and y < n and (m := get((parts[x], parts[y]))):
                    heapq.heappush(queue, (m[0], x, parts[x], parts[y]))
        return [p for p in parts if p >= 0]

    def _learn(self, word: str) -> tuple[int, str, str]:
        ids = self.encode_word(word)
        known = len(ids), " ".join(map(str, ids)), " ".join([self.token[i] for i in ids])
        if len(word) <= LONG:
            if len(self._memo) >= MEMO:
                self._memo.clear()
            self._memo[word] = known
        return known

    def encode(self, text: str) -> list[int]:
        """The ids of a text."""
        return [int(i) for word in self.forms(text) for i in word[1].split(" ")]

    def forms(self, text: str) -> list[tuple[int, str, str]]:
        """(number of ids, ids as text, tokens as text) of each word."""
        out: list[tuple[int, str, str]] = []
        for special, part in self.segments(text):
            if special:
                out.append((1, str(self.special[part]), part))
            else:
                get, learn = self._memo.get, self._learn
                out += [get(w) or learn(w) for w in self.pieces(part)]
        return out

    def decode(self, ids: list[int]) -> str:
        """Without a decoder in the file, tokens are put together with single spaces; unknown ids are left out."""
        return " ".join([self.token[i] for i in ids if i in self.token])


def encode_documents(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Real outputs: ``doc_id, ids ARRAY<INT>, decoded STRING`` for each row of ``docs``."""

    def make():
        bpe = WordBpe(tokenizer_path)

        def batch(b: pa.RecordBatch) -> dict:
            ids, decoded = [], []
            for text in b.column("text").to_pylist():
                own = bpe.encode(text)
                ids.append(np.array(own, np.int32))
                decoded.append(bpe.decode(own))
            return {"doc_id": b.column("doc_id"), "ids": pa.array(ids, pa.list_(pa.int32())), "decoded": pa.array(decoded, pa.string())}

        return batch

    rows = id_text(docs, id_col, text_col)
    return map_arrow(rows, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, ids array<int>, decoded string", make, PIECE)


def encoded_digests(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_tokens, ids_sha256, decoded_sha256``: the digests of what :func:`encode_documents` returns."""

    def make():
        bpe = WordBpe(tokenizer_path)

        def batch(b: pa.RecordBatch) -> dict:
            n, ids, decoded = [], [], []
            for text in b.column("text").to_pylist():
                forms = bpe.forms(text)
                counts, id_texts, tokens = zip(*forms) if forms else ((), (), ())
                n.append(sum(counts))
                ids.append(hashlib.sha256(" ".join(id_texts).encode()).hexdigest())
                decoded.append(hashlib.sha256(" ".join(tokens).encode()).hexdigest())
            return {"doc_id": b.column("doc_id"), "n_tokens": pa.array(n, pa.int64()), "ids_sha256": ids, "decoded_sha256": decoded}

        return batch

    rows = id_text(docs, id_col, text_col)
    kind = rows.schema["doc_id"].dataType.simpleString()
    return map_arrow(rows, f"doc_id {kind}, n_tokens bigint, ids_sha256 string, decoded_sha256 string", make, PIECE)
