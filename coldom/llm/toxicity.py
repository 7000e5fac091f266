"""Toxicity through a noisy channel: Viterbi restoring of disguised words, then scoring of the restored text.

1. Character statistics: 4-gram counts of folded letters over all documents,
   added up per task and summed by gram (at most 27^4 rows reach the driver).
2. Channel: leetspeak signs, separators between letters, letters set apart by
   blanks, and repetition span a lattice of letters; the cheapest path under the
   character model is the restored word. Signs at a word's edge are letters or
   punctuation there, too, and a word of signs only is read like any other.
   Neighbouring pieces of at most ``SHORT`` letters are joined where the model
   prefers one word to two.
3. Evidence: log-odds of restored words and word beginnings between toxic and
   other labelled documents, less one standard error and never below zero.
4. Score: boosted trees over sums, maxima and densities of that evidence, fitted
   on evidence from the other half of the labelled sample.

The labelled sample is at most ``max_train`` rows (documented bound). Null and
empty texts have no words and get a score like any text without evidence.
Without labelled rows every score is 0.5. Copies score alike; texts of any
length are read whole; other columns are not looked at.
"""

from __future__ import annotations

import functools
import re
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.llm import trees
from coldom.llm.rows import fold, id_text, map_arrow, matrix
from coldom.plans.durable import stored

LETTERS = 27
GRAMS = LETTERS**4
SPACE = 1 << 17
MEMO = 400_000
PART = 1 << 22  # bytes of text that are looked at together

# Signs that stand for letters.
LEET = {
    "0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "gb", "7": "t", "8": "b", "9": "g",
    "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "<": "c", "€": "e", "£": "l", "¡": "i",
}
SEPARATORS = set(" .-_*~'`·•,:;/\\^=#%&\"?")
EDGES = ".,;:!?\"'`()[]{}<>*#%&|=_-~/\\^$+ "
MARKS = "".join(c for c in EDGES if c not in LEET)  # edge signs that stand for no letter
# Channel costs in nats.
PLAIN, SIGN, KEEP_SIGN, DROP_SEPARATOR, BREAK, SHRINK, KEEP_RUN, JOIN = 0.05, 0.7, 5.0, 0.3, 2.5, 0.2, 4.0, 1.0
# What it costs that a letter-like sign is punctuation at a word's beginning or end.
PUNCTUATION = {"!": (3.0, 0.3), "(": (0.3, 3.0), "<": (0.3, 3.0), "|": (1.0, 1.0), "+": (1.0, 2.5), "$": (5.0, 5.0)}
SHORT = 4  # letters of a piece that may be joined to its neighbour

_letter_run = re.compile(r"([^\W\d_])\1\1").search
_plain = re.compile(r"[^\W\d_]*").fullmatch
_singles = re.compile(rb"\x01{3,}").finditer
_edge = f"[{re.escape(EDGES.strip())}]"
_beginnings = re.compile(f"(?:^|(?<= )){_edge}+").finditer
_ends = re.compile(f"{_edge}+(?= |$)").finditer


@functools.lru_cache(1 << 16)
def folded(char: str) -> int:
    """1 to 26 for a letter with its accents taken off, else 0."""
    base = unicodedata.normalize("NFKD", char.casefold())[:1]
    return ord(base) - 96 if "a" <= base <= "z" else 0


class Codes(dict):
    """:func:`folded` of each character met."""

    def __missing__(self, char: str) -> int:
        self[char] = code = folded(char)
        return code


CODE = Codes()
_CODES = np.array([folded(chr(i)) for i in range(0x250)] + [0], np.int64)


def gram_counts(texts: list[str], piece: int = 1 << 20) -> np.ndarray:
    """Counts of letter 4-grams that never reach back over a word's start."""
    total = np.zeros(GRAMS, np.int64)
    held, size = [], 0
    for i, text in enumerate(texts):
        held += [text, " "]
        size += len(text)
        if size >= piece or i == len(texts) - 1:
            points = np.frombuffer("".join(held).encode("utf-32-le"), np.uint32)
            c = np.concatenate([[0, 0, 0], _CODES[np.minimum(points, 0x250)]])
            third = c[2:-1]
            second = c[1:-2] * (third > 0)
            first = c[:-3] * (second > 0)
            total += np.bincount(((first * LETTERS + second) * LETTERS + third) * LETTERS + c[3:], minlength=GRAMS)
            held, size = [], 0
    return total


def character_counts(docs: DataFrame) -> np.ndarray:
    """4-gram counts over all documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(GRAMS, np.int64)
        for b in batches:
            if b.num_rows:
                total += gram_counts(b.column("text").to_pylist())
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_pydict({"gram": pa.array(at.astype(np.int32)), "n": pa.array(total[at])})

    parts = docs.select("text").mapInArrow(run, "gram int, n bigint").groupBy("gram").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(GRAMS, np.int64)
    out[parts.column("gram").to_numpy()] = parts.column("n").to_numpy()
    return out


def model_costs(counts: np.ndarray) -> np.ndarray:
    """Cost in nats of each 4-gram's last letter: all orders interpolated."""
    c4 = counts.reshape(LETTERS, LETTERS, LETTERS, LETTERS).astype(float)
    c3, c2 = c4.sum(0), c4.sum((0, 1))
    c1 = c2.sum(0)
    share = lambda c: c / np.maximum(c.sum(-1, keepdims=True), 1)
    p = 0.6 * share(c4) + 0.25 * share(c3)[None] + 0.1 * share(c2)[None, None] + 0.04 * share(c1) + 0.01 / LETTERS
    return (-np.log(p)).astype(np.float32).ravel()


def core_size(word: str) -> int:
    """Length of a word without the signs at its edges, 255 at most."""
    return min(len(word if word.isalpha() else word.strip(EDGES) or word), 255)


class Restorer:
    """Viterbi decoding of disguised words under the character model."""

    def __init__(self, costs: np.ndarray):
        self.costs = costs
        self.table: list[float] = []
        self.joined: dict[str, bool] = {}
        self.numbers: dict[str, int] = {}  # short words, and by number what a pair of them needs
        self.state = np.zeros((64, 2 + SHORT), np.int64)  # letters (-1: not plain), context behind them, codes
        self.price = np.zeros((64, 2))  # of the letters, of the whole word

    def floats(self) -> list[float]:
        """The costs as a list, made where they are first used."""
        if not self.table:
            self.table = self.costs.tolist()
        return self.table

    def lattice(self, token: str, fixed: bool = False) -> list[list[tuple[str, float]]]:
        """The strings that each run of equal characters may stand for, with channel costs; ``fixed`` letters stay as they are."""
        out: list[list[tuple[str, float]]] = []
        # A sign that is a whole piece among others is no edge of a word.
        first = {i for m in _beginnings(token) if m.end() < len(token) and token[m.end()] != " " for i in range(*m.span())}
        last = {i for m in _ends(token) if m.start() and token[m.start() - 1] != " " or len(m[0]) == len(token) for i in range(*m.span())}
        for m in re.finditer(r"(.)\1*", token, re.S):
            c, n = m[1], len(m[0])
            if c.isalpha() and fixed:
                ways = [(c * n, PLAIN)]
            elif c.isalpha():
                ways = [(c * n, PLAIN if n <= 2 else KEEP_RUN)]
                if n >= 2:
                    ways.append((c, SHRINK if n > 2 else 1.5))
                if n >= 3:
                    ways.append((c * 2, 2 * SHRINK))
            else:
                ways = [(x * k, SIGN + SHRINK * (n - k)) for x in LEET.get(c, "") for k in range(1, min(n, 2) + 1)]
                ways += [("", DROP_SEPARATOR), (" ", BREAK)] if c in SEPARATORS else [("", KEEP_SIGN * n), (c * n, KEEP_SIGN)]
                if m.start() in first or m.end() - 1 in last:
                    ways.append(("", PUNCTUATION.get(c, (DROP_SEPARATOR,) * 2)[m.end() - 1 in last]))
            out.append(ways)
        return out

    def decode(self, token: str, fixed: bool = False) -> str:
        """The cheapest reading of a token; ties go to the reading found first."""
        costs, square = self.floats(), LETTERS * LETTERS
        states: dict[int, tuple[float, tuple | None, str]] = {0: (0.0, None, "")}
        for ways in self.lattice(token, fixed):
            new: dict[int, tuple[float, tuple | None, str]] = {}
            for context, state in states.items():
                for said, cost in ways:
                    at, total = context, state[0] + cost
                    for c in said:
                        code = CODE[c]
                        total += costs[at * LETTERS + code]
                        at = at % square * LETTERS + code if code else 0
                    if at not in new or total < new[at][0]:
                        new[at] = (total, state, said)
            states = new
        best, end = None, float("inf")
        for context, state in states.items():
            total = state[0] + costs[context * LETTERS]
            if total < end:
                best, end = state, total
        said = []
        while best is not None:
            said.append(best[2])
            best = best[1]
        return "".join(reversed(said))

    def words(self, token: str, fixed: bool = False) -> list[str]:
        """The words of the cheapest reading."""
        return [w for part in self.decode(token, fixed).split() if (w := part.strip(EDGES)) and any(c.isalpha() for c in w)]

    def word(self, token: str) -> list[str]:
        """Restored words of one lower-case token."""
        if token.isalpha() and not _letter_run(token):
            return [token]
        core, inner = token.strip(EDGES), token.strip(MARKS)
        plain = bool(_plain(core)) and not _letter_run(core)
        if plain and core == inner:
            return [core] if core else []
        if not any(c.isalpha() or c in LEET for c in inner):
            return []
        return self.words(inner, bool(core) and plain)

    def letters(self, word: str) -> tuple[int, float]:
        """Context and cost behind the letters of a plain word."""
        at, total, costs = 0, 0.0, self.floats()
        for c in word:
            code = CODE[c]
            total += costs[at * LETTERS + code]
            at = at % LETTERS**2 * LETTERS + code if code else 0
        return at, total

    def cost(self, word: str) -> float:
        """Cost of a plain word under the model."""
        at, total = self.letters(word)
        return total + self.floats()[at * LETTERS]

    def one_word(self, left: str, right: str) -> bool:
        """Whether two neighbouring pieces are read as one word."""
        key = f"{left} {right}"
        if (got := self.joined.get(key)) is None:
            if _plain(left) and _plain(right):
                got = self.cost(left + right) + JOIN < self.cost(left) + self.cost(right)
            else:
                both, single = self.words(left + right), [*self.word(left), *self.word(right)]
                got = len(both) == 1 and self.cost(both[0]) + JOIN < sum(map(self.cost, single)) if len(single) > 1 else len(both) == 1 and both != single
            if len(self.joined) >= MEMO:
                self.joined.clear()
            self.joined[key] = got
        return got

    def number(self, word: str) -> int:
        """A number for a short word, under which its letters are kept."""
        n = len(self.numbers)
        if n == len(self.price):
            self.state, self.price = (np.concatenate([x, np.zeros_like(x)]) for x in (self.state, self.price))
        piece = word.strip(MARKS) or word
        self.state[n] = -1
        if _plain(piece):
            at, total = self.letters(piece)
            self.state[n, : 2 + len(piece)] = len(piece), at, *(CODE[c] for c in piece)
            self.price[n] = total, total + self.floats()[at * LETTERS]
        self.numbers[word] = n
        return n

    def one_words(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """:meth:`one_word` for pairs of plain pieces, by number: the right piece's letters go on from the left one's context."""
        costs = self.costs
        at, total, size = self.state[left, 1], self.price[left, 0], self.state[right, 0]
        for k in range(SHORT):
            code = self.state[right, 2 + k]
            more = k < size
            total = np.where(more, total + costs[np.where(more, at * LETTERS + code, 0)].astype(float), total)
            at = np.where(more, np.where(code > 0, at % LETTERS**2 * LETTERS + code, 0), at)
        return total + costs[at * LETTERS].astype(float) + JOIN < self.price[left, 1] + self.price[right, 1]

    def numbered(self, words: list[str]) -> np.ndarray:
        """Numbers of short words; those of earlier calls may lose theirs."""
        if len(self.numbers) >= MEMO:
            self.numbers.clear()
        known = self.numbers.get
        return np.array([n if (n := known(w)) is not None else self.number(w) for w in words], np.int64)

    def neighbours(self, words: list[str], first: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Those of the places ``first``, where short words of these numbers follow each other, whose pieces are read as one word."""
        one = (self.state[left, 0] >= 0) & (self.state[right, 0] >= 0)
        mixed = np.flatnonzero(~one)
        one[one] = self.one_words(left[one], right[one])
        for k in mixed.tolist():
            one[k] = self.one_word(*(w.strip(MARKS) or w for w in words[first[k] : first[k] + 2]))
        return first[one]

    def apart(self, words: list[str], size: bytes | None = None, joined: np.ndarray | None = None) -> list[str]:
        """Words hidden in runs of at least three single characters or of short pieces; edge signs do not count.

        ``size`` holds :func:`core_size` of the words, ``joined`` the places of :meth:`neighbours`.
        """
        if size is None or joined is None:
            size = bytes(map(core_size, words))
            short = np.frombuffer(size, np.uint8) <= SHORT
            first = np.flatnonzero(short[:-1] & short[1:])
            joined = self.neighbours(words, first, *(self.numbered([words[i + k] for k in (0, 1) for i in first.tolist()]).reshape(2, -1)))
        out = []
        for m in _singles(size):
            line = " ".join(w.strip(MARKS) or w for w in words[m.start() : m.end()])
            if any(c.isalpha() or c in LEET for c in line):
                out += self.words(line)
        if len(joined):
            for run in np.split(joined, np.flatnonzero(np.diff(joined) > 1) + 1):
                start, end = int(run[0]), int(run[-1]) + 2
                if max(size[start:end]) > 1:
                    whole = "".join(w.strip(MARKS) or w for w in words[start:end])
                    out += [whole] if _plain(whole) and not _letter_run(whole) else self.words(whole)
        return out

    def restore(self, text: str) -> str:
        """The text in lower case with disguised words restored."""
        words = text.lower().split()
        return " ".join([*(w for t in words for w in self.word(t)), *self.apart(words)])


_BEGUN = [(k, zlib.crc32(b"%d:" % k)) for k in range(4, 9)]
_WHOLE = zlib.crc32(b"=")


def marks(word: str) -> list[int]:
    """Hashed features of a restored word: itself and its beginnings."""
    if word.isascii():
        b = word.encode()
        return [zlib.crc32(b[:k], begun) % SPACE for k, begun in _BEGUN if len(b) > k] + [zlib.crc32(b, _WHOLE) % SPACE]
    return [zlib.crc32(word[:k].encode(), begun) % SPACE for k, begun in _BEGUN if len(word) > k] + [zlib.crc32(word.encode(), _WHOLE) % SPACE]


_CRC = np.array([zlib.crc32(bytes([i])) ^ zlib.crc32(b"\0") for i in range(256)], np.uint32)
LONGEST = 32


def latin_words(words: pa.StringArray) -> np.ndarray:
    """Which are 1 to ``LONGEST`` bytes of small Latin letters, some with accents, surely none of them three times in a row."""
    ends = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1]
    size = np.diff(ends)
    b = np.frombuffer(words.buffers()[2] or b"", np.uint8)
    b = np.concatenate([b[: ends[-1]], np.zeros(6, np.uint8)])
    lead = b == 0xC3
    after = np.concatenate([[False], lead[:-1]])
    fine = (b >= 97) & (b <= 122) | lead | after & (b >= 0xA0) & (b != 0xB7) | after & (b == 0x9F)
    same = [b[:-k] == b[k:] for k in (1, 2)]
    run = np.zeros(len(b), bool)
    run[:-2] = same[0][:-1] & same[0][1:]
    run[:-5] |= lead[:-5] & same[1][:-3] & same[1][1:-2] & same[1][2:-1] & same[1][3:]
    bad = np.concatenate([[0], np.cumsum(~fine | run)])
    return (bad[ends[1:]] == bad[ends[:-1]]) & (size > 0) & (size <= LONGEST)


def marks_of(words: pa.StringArray) -> tuple[np.ndarray, np.ndarray]:
    """:func:`marks` of :func:`latin_words`, a row for each kind, and which of them a word has."""
    ends = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1]
    size = np.diff(ends)
    b = np.frombuffer(words.buffers()[2] or b"\0", np.uint8)
    column = np.arange(size.max(initial=1))
    b = b[np.minimum(ends[:-1, None] + column, len(b) - 1)]
    inside = column < size[:, None]
    char = np.cumsum(inside & (b & 0xC0 != 0x80), axis=1)  # 1 for the first character
    count = char[:, -1] if len(b) else np.zeros(0, np.int64)
    features, has = [], []
    for k, begun in [*_BEGUN, (0, _WHOLE)]:
        crc = np.full(len(b), begun ^ 0xFFFFFFFF, np.uint32)
        for j in range(min(2 * k, len(column)) if k else len(column)):
            more = inside[:, j] & (char[:, j] <= k) if k else inside[:, j]
            crc = np.where(more, _CRC[(crc ^ b[:, j]) & 255] ^ crc >> 8, crc)
        features.append((crc ^ np.uint32(0xFFFFFFFF)).astype(np.int64) % SPACE)
        has.append(count > k)
    return np.array(features), np.array(has)


def evidence_weights(toxic: np.ndarray, other: np.ndarray, n_toxic: int, n_other: int) -> np.ndarray:
    """Log-odds of document frequencies, less one standard error, at least 0."""
    a, b = toxic + 0.3, other + 0.3 * max(1.0, n_other / max(1, n_toxic))
    odds = np.log(a / max(1, n_toxic)) - np.log(b / max(1, n_other))
    return np.maximum(0.0, odds - np.sqrt(1 / a + 1 / b)).astype(np.float32)


class Evidence:
    """What a document's restored words say under given weights."""

    SIZE = 11

    def __init__(self, restorer: Restorer, weights: np.ndarray):
        self.restorer, self.array, self.weights = restorer, weights, weights.tolist()
        self.memo: dict[str, float] = {}

    def strength(self, word: str) -> float:
        """The strongest feature of a restored word."""
        weights = self.weights
        return max([weights[i] for i in marks(word)])

    def token(self, token: str) -> float:
        """The strongest feature of a token's restored words."""
        if (got := self.memo.get(token)) is None:
            if len(self.memo) >= MEMO:
                self.memo.clear()
            self.memo[token] = got = max([self.strength(w) for w in self.restorer.word(token)], default=0.0)
        return got

    def tokens(self, tokens: pa.StringArray) -> tuple[np.ndarray, np.ndarray]:
        """:meth:`token` and :func:`core_size` of different tokens. Those that are plainly one word of Latin letters are taken together."""
        core = pc.utf8_trim(tokens, characters=EDGES)
        found, plain = np.zeros(len(tokens)), latin_words(core) & pc.equal(core, pc.utf8_trim(tokens, characters=MARKS)).to_numpy(zero_copy_only=False)
        features, has = marks_of(core.filter(pa.array(plain)))
        found[plain] = np.where(has, self.array[features], -np.inf).max(0)
        rest = np.flatnonzero(~plain)
        found[rest] = list(map(self.token, tokens.take(pa.array(rest)).to_pylist()))
        size = pc.utf8_length(core).to_numpy()
        return found, np.minimum(np.where(size > 0, size, pc.utf8_length(tokens).to_numpy()), 255).astype(np.uint8)

    def of(self, texts: list[str]) -> np.ndarray:
        """A row for each text."""
        split = [t.lower().split() for t in texts]
        words = [w for line in split for w in line]
        out = np.zeros((len(texts), self.SIZE))
        if not words:
            return out
        coded = pa.array(words, pa.string()).dictionary_encode()
        at = coded.indices.to_numpy()
        strength, size = self.tokens(coded.dictionary)
        found, sizes = strength[at], size[at]
        ends = np.cumsum([len(line) for line in split])
        follows = sizes <= SHORT
        follows = follows[:-1] & follows[1:]
        follows[ends[(ends > 0) & (ends < len(words))] - 1] = False
        first = np.flatnonzero(follows)
        short = np.flatnonzero(size <= SHORT)
        number = np.zeros(len(size), np.int64)
        number[short] = self.restorer.numbered(coded.dictionary.take(pa.array(short)).to_pylist())
        joined = self.restorer.neighbours(words, first, number[at[first]], number[at[first + 1]])
        cuts = np.searchsorted(joined, ends)
        for k, line in enumerate(split):
            if line:
                b, a = ends[k], ends[k] - len(line)
                hidden = self.restorer.apart(line, sizes[a:b].tobytes(), joined[cuts[k - 1] if k else 0 : cuts[k]] - a)
                e = np.concatenate([found[a:b], list(map(self.strength, hidden))])
                top = np.sort(e)[::-1][:3]
                out[k, : len(top)] = top
                strong = e > 1
                out[k, 3:] = (e.sum(), e.mean(), strong.sum(), strong.mean(), (e > 2).sum(), (e > 2).mean(), len(set(at[a:b][found[a:b] > 1].tolist())), np.log1p(len(e)))
        return out


def _sums(sample: DataFrame, restorer: Restorer) -> tuple[np.ndarray, np.ndarray]:
    """Document frequencies of features by half and label, and numbers of documents by half and label."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((4, SPACE + 1), np.int64)
        for b in batches:
            for cell, text in zip(b.column("cell").to_pylist(), b.column("text").to_pylist()):
                words = text.lower().split()
                seen = {f for t in set(words) for w in restorer.word(t) for f in marks(w)} | {f for w in restorer.apart(words) for f in marks(w)}
                total[cell, list(seen)] += 1
                total[cell, SPACE] += 1
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_pydict({"at": pa.array(at), "n": pa.array(total.ravel()[at])})

    parts = sample.select("cell", "text").mapInArrow(run, "at bigint, n bigint").groupBy("at").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(4 * (SPACE + 1), np.int64)
    out[parts.column("at").to_numpy()] = parts.column("n").to_numpy()
    out = out.reshape(2, 2, SPACE + 1)
    return out[:, :, :SPACE], out[:, :, SPACE]


def fit(docs: DataFrame, labels: DataFrame, label: str, allowed, max_train: int) -> tuple[Restorer, np.ndarray, trees.Forest]:
    """Character model, evidence weights and score of ``docs`` (doc_id, text)."""
    restorer = Restorer(model_costs(character_counts(docs)))
    own = labels.select("doc_id", F.col(label).cast("int").alias("y")).where(F.col("y").isNotNull() & allowed)
    some = own.orderBy(F.xxhash64("doc_id"), "doc_id", "y").limit(max_train)
    cell = (F.crc32(F.concat(F.lit("half"), F.col("doc_id").cast("string")).cast("binary")) % 2 * 2 + F.col("y")).cast("int")
    sample = stored(docs.join(F.broadcast(some), "doc_id").select("doc_id", "text", "y", cell.alias("cell")), "toxic-sample")
    found, size = _sums(sample, restorer)
    halves = [evidence_weights(found[k, 1], found[k, 0], *size[k, ::-1]) for k in (0, 1)]
    both = evidence_weights(found[:, 1].sum(0), found[:, 0].sum(0), *size.sum(0)[::-1])

    def make():
        by_half = [Evidence(restorer, w) for w in reversed(halves)]

        def batch(b: pa.RecordBatch) -> dict:
            half, texts = b.column("cell").to_numpy() // 2, b.column("text").to_pylist()
            x = np.zeros((len(texts), Evidence.SIZE))
            for h, evidence in enumerate(by_half):
                x[half == h] = evidence.of([t for t, own in zip(texts, half == h) if own])
            return {"x": pa.array(list(x), pa.list_(pa.float64())), "y": b.column("y")}

        return batch

    rows = map_arrow(sample.select("cell", "text", "y"), "x array<double>, y int", make, PART).toArrow()
    y = rows.column("y").to_numpy().astype(float)
    return restorer, both, trees.boost(matrix(rows.column("x")), y, trees=40, depth=4)


def toxicity_scores(docs: DataFrame, labels: DataFrame, folds: int = 4, held: int = 2, threshold: float = 0.3, max_train: int = 16_000) -> DataFrame:
    """``doc_id, held_out, score, predicted``; labels come only from rows outside the held-out fold."""
    rows = id_text(docs)
    restorer, weights, model = fit(rows, labels, "toxic", fold("doc_id", folds) != held, max_train)

    def make():
        evidence = Evidence(restorer, weights)

        def batch(b: pa.RecordBatch) -> dict:
            return {"doc_id": b.column("doc_id"), "score": model.probability(evidence.of(b.column("text").to_pylist()))}

        return batch

    scored = map_arrow(rows, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double", make, PART)
    return scored.select("doc_id", (fold("doc_id", folds) == held).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
