"""Exact token counts of every prefix of a text by dynamic programming.

The encoding of a string ends in one certain token, and what stands before that
token is the encoding of the shorter string. So one token and one count per
prefix describe the encodings of all prefixes of a word: at each position the
last token is the only vocabulary entry ending there that is compatible with
the last token where it starts. Two tokens are compatible if their joint bytes
encode as just these two. A prefix of a text is whole words plus a prefix of
one word, closed by the word-end mark, so a text's table is the running sum
over its words and the closed counts inside them. Truncation and budget
questions are answered from the table without encoding again; ``stored_prefixes``
keeps it as columns, and ``budget_answers`` reads them with array functions.

A special string counts as one token once it is complete. A part of one is plain
text, whose marks run together with marks right before it.

A null text counts as empty (0 tokens). Ties and repeated rows count alike; a
text of any length takes time linear in its number of words. A word of over
``LONG`` characters is not kept in the memo.
"""

from __future__ import annotations

from bisect import bisect_right
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.llm.bpe import LONG, MEMO, WordBpe
from coldom.llm.rows import id_text, map_arrow


class PrefixTable:
    """Counts of one text: its first ``k`` words have ``totals[k]`` tokens. ``leads`` are the marks that a special string follows."""

    def __init__(self, counter: PrefixCounter, words: list[str], counts: list[int], leads: dict[int, str] | None = None):
        self.counter, self.words, self.leads = counter, words, leads or {}
        self.totals = list(accumulate(counts, initial=0))

    @property
    def n_tokens(self) -> int:
        return self.totals[-1]

    def count(self, n_words: int, n_bytes: int = 0) -> int:
        """Tokens of the first ``n_words`` words and ``n_bytes`` bytes of the next."""
        return self.totals[n_words] + (self.inner(n_words)[n_bytes - 1] if n_bytes else 0)

    def inner(self, k: int) -> list[int]:
        """Tokens that the prefixes of word ``k`` add to the words before it."""
        return self.counter.prefixes(self.words[k], self.leads.get(k, ""))

    def fit(self, budget: int) -> tuple[int, int]:
        """The most whole words that stay within ``budget`` tokens, and how many tokens they take."""
        k = bisect_right(self.totals, budget) - 1
        return k, self.totals[k]

    def windows(self, budget: int) -> list[tuple[int, int]]:
        """Word ranges of consecutive chunks of at most ``budget`` tokens; a word above the budget stands alone."""
        out, at = [], 0
        while at < len(self.words):
            to = max(at + 1, bisect_right(self.totals, self.totals[at] + budget) - 1)
            out.append((at, to))
            at = to
        return out


class PrefixCounter:
    """The dynamic program over one vocabulary."""

    def __init__(self, bpe: WordBpe):
        self.bpe = bpe
        to_byte = {c: b for b, c in enumerate(bpe.alphabet)}
        self.open: dict[bytes, int] = {}
        self.shut: dict[bytes, int] = {}
        self.parts: dict[int, list[int]] = {}
        for token, i in bpe.vocab.items():
            last = bool(bpe.end) and token.endswith(bpe.end)
            raw = bytes(to_byte[c] for c in (token[: -len(bpe.end)] if last else token))
            own = [bpe.inner[b] for b in raw]
            if last:
                own[-1] = bpe.final[raw[-1]]
            self.parts[i] = own
            (self.shut if last else self.open)[raw] = i
        self.most = max(map(len, self.parts.values()))
        self._pair: dict[tuple[int, int], bool] = {}
        self._memo: dict[str, int] = {}
        self._inside: dict[tuple[str, str], list[int]] = {}

    def compatible(self, a: int, b: int) -> bool:
        """Whether the bytes of both encode as the two of them; a is -1 at the start of a word."""
        if (known := self._pair.get((a, b))) is None:
            parts = [*(self.parts[a] if a >= 0 else ()), *self.parts[b]]
            known = self._pair[a, b] = self.bpe.merged(parts) == ([b] if a < 0 else [a, b])
            if len(self._pair) > 4 * MEMO:
                self._pair.clear()
        return known

    def _inner(self, raw: bytes) -> tuple[list[int], list[int]]:
        """Last token and token count of every prefix of a word whose end is still open."""
        last, counts = [-1], [0]
        get, pair, most = self.open.get, self._pair.get, self.most
        for i in range(1, len(raw) + 1):
            for j in range(max(0, i - most), i):
                t = get(raw[j:i])
                if t is not None and ((ok := pair((last[j], t))) or ok is None and self.compatible(last[j], t)):
                    last.append(t)
                    counts.append(counts[j] + 1)
                    break
        return last, counts

    def _close(self, raw: bytes, last: list[int], counts: list[int], i: int) -> int:
        """Token count of the first ``i`` bytes with the word-end mark on the last of them."""
        for j in range(max(0, i - self.most), i):
            t = self.shut.get(raw[j:i])
            if t is not None and self.compatible(last[j], t):
                return counts[j] + 1
        raise ValueError("the vocabulary lacks a byte")

    def prefixes(self, word: str, lead: str = "") -> list[int]:
        """Token counts of the prefixes of 1, 2, ... bytes, each closed by the word-end mark; ``lead`` is what a special string follows."""
        if (known := self._inside.get((word, lead))) is None:
            if word in self.bpe.special:
                before = self.plain(lead)
                known = [*(self.plain(lead + word[:i]) - before for i in range(1, len(word))), 1]  # special strings are ASCII
            else:
                raw = word.encode()
                table = self._inner(raw)
                known = [self._close(raw, *table, i) for i in range(1, len(raw) + 1)]
            if len(word) <= LONG:
                if len(self._inside) >= MEMO // 4:
                    self._inside.clear()
                self._inside[word, lead] = known
        return known

    def plain(self, text: str) -> int:
        """Token count of a text without special strings."""
        return sum(map(self.word, self.bpe.pieces(text)))

    def word(self, word: str) -> int:
        """Token count of a whole word."""
        if (known := self._memo.get(word)) is None:
            raw = word.encode()
            known = self._close(raw, *self._inner(raw[:-1]), len(raw))
            if len(word) <= LONG:
                if len(self._memo) >= 2 * MEMO:
                    self._memo.clear()
                self._memo[word] = known
        return known

    def table(self, text: str) -> PrefixTable:
        words: list[str] = []
        counts: list[int] = []
        leads: dict[int, str] = {}
        get, word, before = self._memo.get, self.word, ""
        for special, part in self.bpe.segments(text):
            if special:
                if before and len(self.bpe.pieces(f"{before[-1]}<")) == 1:
                    leads[len(words)] = words[-1]
                words.append(part)
                counts.append(1)
                before = ""
                continue
            new = self.bpe.pieces(part)
            words += new
            counts += [get(w) or word(w) for w in new]
            before = part
        return PrefixTable(self, words, counts, leads)


def token_counts(docs: DataFrame, tokenizer_path: str, limit: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit, fit_words, fit_tokens``; the last two answer a truncation to ``limit``."""

    def make():
        counter = PrefixCounter(WordBpe(tokenizer_path))

        def batch(b: pa.RecordBatch) -> dict:
            out: dict[str, list] = {k: [] for k in ("n_bytes", "n_tokens", "over_limit", "fit_words", "fit_tokens")}
            for text in b.column("text").to_pylist():
                table = counter.table(text)
                fit = table.fit(limit)
                for k, v in zip(out, (len(text.encode()), table.n_tokens, table.n_tokens > limit, *fit)):
                    out[k].append(v)
            return {"doc_id": b.column("doc_id")} | {k: pa.array(v, pa.bool_() if k == "over_limit" else pa.int64()) for k, v in out.items()}

        return batch

    rows = id_text(docs, id_col, text_col)
    kind = rows.schema["doc_id"].dataType.simpleString()
    return map_arrow(rows, f"doc_id {kind}, n_bytes bigint, n_tokens bigint, over_limit boolean, fit_words bigint, fit_tokens bigint", make)


def stored_prefixes(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, totals ARRAY<INT>, inner ARRAY<ARRAY<INT>>``: the whole table of each text.

    ``totals[k]`` is the count of the first k words, ``inner[k]`` what the prefixes of word k add to it, byte by byte.
    """

    def make():
        counter = PrefixCounter(WordBpe(tokenizer_path))

        def batch(b: pa.RecordBatch) -> dict:
            texts = b.column("text").to_pylist()
            tables = [counter.table(t) for t in texts]
            inner = [[t.inner(k) for k in range(len(t.words))] for t in tables]
            return {
                "doc_id": b.column("doc_id"), "n_bytes": pa.array([len(t.encode()) for t in texts], pa.int64()),
                "totals": pa.array([t.totals for t in tables], pa.list_(pa.int32())), "inner": pa.array(inner, pa.list_(pa.list_(pa.int32()))),
            }

        return batch

    rows = id_text(docs, id_col, text_col)
    return map_arrow(rows, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, n_bytes bigint, totals array<int>, inner array<array<int>>", make)


def budget_answers(table: DataFrame, budget: int) -> DataFrame:
    """``doc_id, fit_words, fit_tokens, fit_bytes, all_fits`` from :func:`stored_prefixes`: whole words within the budget, and bytes of the next word that still fit."""
    words = F.size(F.filter("totals", lambda n: n <= budget)) - 1
    at = table.withColumns({"fit_words": words, "fit_tokens": F.get("totals", words)})
    left = F.filter(F.coalesce(F.get("inner", F.col("fit_words")), F.array().cast("array<int>")), lambda n: F.col("fit_tokens") + n <= budget)
    return at.select("doc_id", "fit_words", "fit_tokens", F.size(left).alias("fit_bytes"), (F.col("fit_words") == F.size("totals") - 1).alias("all_fits"))
