"""Toxicity scores behind a noisy-channel decoder.

A token that looks disguised (leetspeak, stretched letters, spaced-out or dotted letters) spans a lattice of plain
readings. A Viterbi search under a character language model of the training text picks the likeliest reading, and
the restored text is scored: every word gives the evidence of its best word-start n-gram in a lexicon learned from
labelled rows, and a logistic link over a document's strongest evidence gives the score. ``train`` learns from every
labelled row and its whole text, but for the held-out fifth of doc_ids: words, the character model's n-grams of all of
them, features and the link's sums are counted by Spark's tasks, and the driver sees the lexicon and the n-grams only.

Defined cases: null and empty texts score like a text without evidence; without labelled rows, or with one label
only, every score is the share of toxic rows there; rows with equal doc_id are each scored, each of their distinct texts
is learned from, and several labels of one doc_id count as toxic if any is; tokens of any length are decoded (runs in
those above 64 characters count as two); other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import math
import operator
import re
import zlib
from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field
from functools import cache, cached_property, lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import chunked, crc_mod, cut, filter_texts

#: Folds of the training rows; the link is fitted on evidence from lexicons of the other folds.
FOLDS = 4
#: Words that a worker remembers, and counts that it gathers before it hands them on.
REMEMBERED, GATHERED = 300_000, 400_000
ORDER = 4
BREAK = "\x02"

# Characters that stand for letters.
LEET = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "il", "|": "il", "+": "t", "(": "c", "<": "c", "€": "e", "£": "l", "¡": "i", "*": "aeiou", "#": "aeiou"}

_TOKEN = re.compile(r"[^\s]+")
_SPACED = re.compile(r"(?<![^\W_])(?:[^\W_][\s.\-_*~|]{1,3}){2,}[^\W_](?![^\W_])|(?<![^\W_])[\w@$!]{1,2}(?:[.\-_*~][\w@$!]{1,2}){2,}(?![^\W_])")
_WORD = re.compile(r"[^\W\d_]+")
_RUN = re.compile(r"(.)\1{2,}", re.S)
#: Signs that end or cut a token; those that the channel reads as letters stay.
_AROUND, _BETWEEN = ".,;:?\"'", re.compile(r"[.,;:?\"')]+")
_STRETCH = re.compile(r"([^\W\d_])\1\1")
_MIXED = re.compile(r"[^\W\d_][^\w\s]*[0-9@$!|+(<€£¡*#]+[^\w\s]*[^\W\d_]|^[0-9@$!|+(<€£¡]+[^\W\d_]{2,}|[^\W\d_]{2,}[0-9@$|+€£]+$")


#: What a character is: for words, signs, letters, space, separators within spaced-out words, tight separators, parts of dotted words.
_ALNUM, _ASIGN, _LETTER, _SPACE, _TIGHT, _PART = 1, 2, 4, 8, 16, 32


@cache
def _kinds() -> np.ndarray:
    every = "".join(map(chr, range(0x110000)))
    out = np.zeros(len(every), np.uint8)
    for bit, kind in ((_ALNUM, r"[^\W_]+"), (_ASIGN, _SIGN.pattern), (_LETTER, r"[^\W\d_]+"), (_SPACE, r"\s+"), (_TIGHT, r"[.\-_*~]"), (_PART, r"[\w@$!]+")):
        for m in re.finditer(kind, every):
            out[m.start() : m.end()] |= bit
    return out


def _distinct(keys: np.ndarray) -> np.ndarray:
    keys = np.sort(keys)
    return keys[np.diff(keys, prepend=-1) != 0]


@dataclass
class _Words:
    """The distinct words of texts: pairs of a text's position and a position in ``values``, in order of the texts."""

    text: np.ndarray
    word: np.ndarray
    said: str
    texts: int

    @classmethod
    def of(cls, letters: bytes | np.ndarray, ends: np.ndarray, counts: np.ndarray, more: list[tuple[int, str]] = ()) -> _Words:
        """Of words written without gaps, where each ends, how many each text has, and more words of some texts."""
        strings = pa.LargeStringArray.from_buffers(len(ends), pa.py_buffer(np.concatenate(([0], ends)).astype(np.int64)), pa.py_buffer(letters))
        text = np.repeat(np.arange(len(counts)), counts)
        if more:
            strings = pa.concat_arrays([strings, pa.array([w for _, w in more], pa.large_string())])
            text = np.concatenate((text, np.array([i for i, _ in more], np.int64)))
        coded = strings.dictionary_encode()
        n = max(1, len(coded.dictionary))
        text, word = np.divmod(_distinct(text * n + coded.indices.to_numpy()), n)
        said = pc.binary_join(pa.ListArray.from_arrays([0, len(coded.dictionary)], coded.dictionary), pa.scalar(" ", pa.large_string()))[0].as_py()
        return cls(text, word, said, len(counts))

    @cached_property
    def values(self) -> list[str]:
        return self.said.split()

    def spelled(self) -> list[list[str]]:
        """The words of each text."""
        said = list(map(self.values.__getitem__, self.word.tolist()))
        ends = np.searchsorted(self.text, np.arange(self.texts + 1)).tolist()
        return [said[a:b] for a, b in zip(ends, ends[1:])]

    def summaries(self, evidence: np.ndarray) -> list[list[float]]:
        """``summary`` of each text, given the evidence of each pair."""
        on = np.flatnonzero(evidence)
        found = evidence[on].tolist()
        ends = np.searchsorted(self.text[on], np.arange(self.texts + 1)).tolist()
        return [summary(found[a:b], n) for a, b, n in zip(ends, ends[1:], np.bincount(self.text, minlength=self.texts).tolist())]


def _hashed(said: str) -> tuple[np.ndarray, list[np.ndarray]]:
    """Of words with a space between them the lengths, and hashes: of each word as a whole, and of its starts of three to
    seven characters (zero where the word is no longer than that)."""
    code = np.frombuffer((said + " " * 8).encode("utf-32-le"), np.uint32)
    gaps = np.flatnonzero(code[:-7] == 32) if said else np.zeros(0, np.int64)
    first = np.concatenate(([0], gaps[:-1] + 1)) if said else gaps
    length = (gaps - first).astype(np.uint32)
    h, starts = np.zeros(len(first), np.uint32), []
    for k in range(1, 8):
        h = np.where(length >= k, (h ^ code[np.minimum(first + k - 1, len(code) - 1)]) * np.uint32(0x01000193), h)
        if k > 2:
            starts.append(np.where(length > k, h | np.uint32(1), np.uint32(0)))
    return length, [(h ^ length * np.uint32(0x9E3779B1)) | np.uint32(1), *starts]


class _Sieve:
    """Tells which words can have one of the given features: all that have one pass, and few others."""

    def __init__(self, features: list[str]) -> None:
        self.bits = min(31, max(15, (64 * len(features)).bit_length()))
        seen = np.zeros(1 << self.bits, bool)
        seen[self._slots(_hashed(" ".join(g[1:] for g in features if g[0] == "="))[1][0])] = True
        length, hashes = _hashed(" ".join(g[1:] + "." for g in features if g[0] == "^"))  # as starts of longer words
        for k, h in enumerate(hashes[1:], 3):
            seen[self._slots(h[length == k + 1])] = True
        seen[0] = False
        self.seen = np.packbits(seen, bitorder="little")

    def _slots(self, h: np.ndarray) -> np.ndarray:
        return np.maximum((h * np.uint32(0x85EBCA6B)) >> np.uint32(32 - self.bits), h > 0)  # the first for zero only

    def passed(self, words: _Words) -> np.ndarray:
        """Positions of the values that pass."""
        some = np.zeros(len(words.values), np.uint8)
        for slots in map(self._slots, _hashed(words.said)[1]):
            some |= self.seen[slots >> np.uint32(3)] >> (slots & np.uint32(7)).astype(np.uint8) & np.uint8(1)
        return np.flatnonzero(some)


def parts(lowered: list[str]) -> tuple[tuple[bytes, np.ndarray, np.ndarray], list[tuple[list[str], list[str]]]]:
    """The words of texts, as ``_Words.of`` takes them, and of each text the spaced-out or dotted words, squeezed, and the
    other tokens that look disguised.

    Where they can be is told for all texts at once from their characters' kinds; the patterns then look only there.
    """
    kinds = _kinds()
    whole = "\n".join(lowered) + "\n\n\n\n"
    code = np.frombuffer(whole.encode("utf-32-le", "surrogatepass"), np.uint32)
    kind = kinds[code]
    first = np.concatenate(([0], np.cumsum([len(t) + 1 for t in lowered], dtype=np.int64)))
    letter = (kind & _LETTER) != 0
    edge = np.flatnonzero(np.diff(letter, prepend=False))  # where words start, and where they end
    only = code[letter]
    more = (only >= 0x80).view(np.uint8) + (only >= 0x800).view(np.uint8) + (only >= 0x10000).view(np.uint8)  # bytes of UTF-8 after the first
    length = np.diff(edge)[::2]
    size = length + np.add.reduceat(more, np.cumsum(length) - length, dtype=np.int64) if len(length) else length
    words = (only.tobytes().decode("utf-32-le").encode(), np.cumsum(size), np.diff(np.searchsorted(edge[::2], first)))
    del only, more
    out: list[tuple[list[str], list[str]]] = [([], []) for _ in lowered]
    alnum = (kind & _ALNUM) != 0
    single = alnum.copy()
    single[1:] &= ~alnum[:-1]
    single[:-1] &= ~alnum[1:]
    at = np.flatnonzero(single)
    near = np.diff(at) <= 4
    spaced = at[1:-1][near[:-1] & near[1:]] if len(at) > 2 else at[:0]
    tight, part = (kind & _TIGHT) != 0, (kind & _PART) != 0
    at = np.flatnonzero(tight[:-3])
    dotted = at[part[at + 1] & (tight[at + 2] | part[at + 2] & tight[at + 3])]
    for i in np.unique(np.searchsorted(first, np.concatenate((spaced, dotted)), side="right") - 1).tolist():
        out[i][0].extend(re.sub(r"[\s.\-_*~|]+", "", m[0]) for m in _SPACED.finditer(lowered[i]))
    same = code[1:] == code[:-1]
    odd = np.concatenate((np.flatnonzero((kind & _ASIGN) != 0), np.flatnonzero(same[1:] & same[:-1] & letter[:-2])))
    space = np.flatnonzero((kind & _SPACE) != 0)
    nth = np.unique(np.searchsorted(space, odd))
    start = np.where(nth > 0, space[nth - 1] + 1, 0)
    end = space[nth]
    some = np.searchsorted(edge[::2], start) < np.searchsorted(edge[::2], end)  # without a letter nothing is disguised
    start, end = start[some], end[some]
    text = np.searchsorted(first, start, side="right") - 1
    for i, a, b in zip(text.tolist(), start.tolist(), end.tolist()):
        token = whole[a:b]
        if looks_disguised(token):
            out[i][1].append(token)
    return words, out


class _Memo(dict):
    """What ``make`` says of words; the short ones are remembered."""

    def __init__(self, make: Callable[[str], object], most: int = REMEMBERED) -> None:
        self.make, self.most = make, most

    def __missing__(self, word: str) -> object:
        got = self.make(word)
        if len(self) >= self.most:
            self.clear()
        if len(word) <= 64:
            self[word] = got
        return got


def char_grams(words: Iterable[tuple[str, int]], order: int = ORDER) -> Counter:
    """The character n-grams of up to ``order`` characters of words with their numbers; a frequent word weighs little more."""
    out: Counter = Counter()
    for w, n in words:
        n = 1 + int(math.log2(n))
        s = BREAK * (order - 1) + w + BREAK
        out[""] += n * (len(s) - order + 1)
        for k in range(1, order + 1):
            for i in range(order - k, len(s) - k + 1):
                out[s[i : i + k]] += n
    return out


@dataclass
class CharModel:
    """Interpolated character n-grams of words."""

    counts: list[dict[str, int]] = field(default_factory=list)
    symbols: int = 64

    @classmethod
    def fit(cls, words: Counter, order: int = ORDER) -> CharModel:
        return cls.of(char_grams(words.items(), order), order)

    @classmethod
    def of(cls, grams: dict[str, int], order: int = ORDER) -> CharModel:
        """Of counted n-grams; those of each length are a table."""
        counts: list[dict[str, int]] = [{} for _ in range(order + 1)]
        for g, n in grams.items():
            counts[len(g)][g] = n
        return cls(counts, max(2, len(counts[1].keys() - {BREAK})) + 1)

    def __post_init__(self) -> None:
        self.known: dict[tuple[str, str], float] = {}

    def __getstate__(self) -> dict:
        return self.__dict__ | {"known": {}}

    def log_p(self, context: str, symbol: str) -> float:
        got = self.known.get((context, symbol))
        if got is None:
            if len(self.known) > REMEMBERED:
                self.known.clear()
            got = self.known[context, symbol] = self._log_p(context, symbol)
        return got

    def _log_p(self, context: str, symbol: str) -> float:
        p = 1.0 / self.symbols
        total = self.counts[0].get("", 0)
        for k in range(1, len(self.counts)):
            c = context[len(context) - (k - 1) :] if k > 1 else ""
            seen = self.counts[k - 1].get(c, 0) if k > 1 else total
            if not seen:
                break
            p = (self.counts[k].get(c + symbol, 0) + 3.0 * p) / (seen + 3.0)
        return math.log(p)


_SIGNS = frozenset("0123456789@$!|+(<€£¡*#")
_SIGN = re.compile(r"[0-9@$!|+(<€£¡*#]")


def looks_disguised(token: str) -> bool:
    return bool(_STRETCH.search(token) or _MIXED.search(token))


@lru_cache(4096)
def _options(c: str, n: int) -> list[tuple[str, float]]:
    letters = c if c.isalpha() else LEET.get(c, "")
    if not letters:
        return [("", -0.5)]  # a separator or a sign within a word
    cost = 0.0 if c.isalpha() else -0.7
    opts = []
    for x in letters:
        opts.append((x, cost - (0.0 if n == 1 else 0.7)))
        if n >= 2:
            opts.append((x * 2, cost - (0.0 if n == 2 else 0.7)))
        if not c.isalpha() and n >= 3:
            opts.append((x * n, cost - 0.7))
    return opts


def readings(token: str) -> list[list[tuple[str, float]]]:
    """The lattice: for each run of equal characters what it may stand for, with the channel's log cost."""
    return [_options(m[1], len(m[0])) for m in re.finditer(r"(.)\1*", token, re.S)]


def folded(token: str) -> str:
    """A long token with runs of three and more equal characters as two, so that a word of any length can be stretched."""
    return _RUN.sub(r"\1\1", token) if len(token) > 64 else token


def decode(token: str, model: CharModel, breaks: bool = False) -> str:
    """The likeliest plain reading of a token (Viterbi over the last characters); ``breaks`` lets words end anywhere."""
    keep = max(1, len(model.counts) - 2)
    # What was read so far is a chain of (earlier, letters), so that long tokens are not copied at each step.
    best: dict[str, tuple[float, tuple]] = {BREAK * keep: (0.0, ())}
    for opts in readings(token):
        nxt: dict[str, tuple[float, tuple]] = {}
        for state, (score, text) in best.items():
            ways = [(score, state, text)]
            if breaks and text:
                ways.append((score + model.log_p(state, BREAK), BREAK * keep, (text, " ")))
            for base, at, said in ways:
                for letters, cost in opts:
                    s, c = base + cost, at
                    for x in letters:
                        s += model.log_p(c, x)
                        c = (c + x)[-keep:]
                    if c not in nxt or s > nxt[c][0]:
                        nxt[c] = (s, (said, letters) if letters else said)
        best = nxt
    _, chain = max(((s + model.log_p(c, BREAK), t) for c, (s, t) in best.items()), key=lambda x: x[0], default=(0.0, ()))
    out = []
    while chain:
        chain, letters = chain
        out.append(letters)
    return "".join(reversed(out))


def grams(word: str) -> list[str]:
    """Features of a word: itself, and its starts of three to seven characters."""
    return ["=" + word, *["^" + word[:k] for k in range(3, min(7, len(word) - 1) + 1)]]


@dataclass
class Lexicon:
    """Evidence of features, the link's coefficients, and the character model."""

    weight: dict[str, float] = field(default_factory=dict)
    link: tuple[float, ...] = (0.0,) * 5
    prior: float = 0.0
    chars: CharModel = field(default_factory=CharModel)

    def __post_init__(self) -> None:
        self.memory = _Memo(self.of_word)
        self.said: dict[str, list[str]] = {}
        # Only a word with evidence of its own, or whose start begins a start with evidence, can have any.
        self.whole = {g[1:]: w for g, w in self.weight.items() if g[0] == "="}
        self.starts = {g[1:]: w for g, w in self.weight.items() if g[0] == "^"}
        self.heads = {g[:k]: 0.0 for g in self.starts for k in range(3, len(g))} | self.starts

    def __getstate__(self) -> dict:
        return {k: getattr(self, k) for k in ("weight", "link", "prior", "chars")}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self.__post_init__()

    @cached_property
    def sieve(self) -> _Sieve:
        return _Sieve(list(self.weight))

    def of_word(self, word: str) -> float:
        got = self.whole.get(word, 0.0)
        for k in range(3, min(7, len(word) - 1) + 1):
            start = self.heads.get(word[:k])
            if start is None:
                break
            if start > got:
                got = start
        return got

    def restored(self, text: str) -> list[str]:
        """Plain readings of a text's disguised tokens."""
        return self.readings_of(*parts([text])[1][0])

    def readings_of(self, spaced: list[str], tokens: list[str]) -> list[str]:
        """Plain words of the disguises that ``parts`` found in a text."""
        out: list[str] = []
        if self.chars.counts:
            for x in spaced:
                out += self._once(" " + x, lambda: decode(x, self.chars, breaks=True).split())
            for t in set(tokens):
                out += self._once(t, lambda: _WORD.findall(" ".join(x for p in _BETWEEN.split(t.strip(_AROUND)) if p for x in self.decoded(p))))
        return out

    def _once(self, key: str, make: Callable[[], list[str]]) -> list[str]:
        got = self.said.get(key)
        if got is None:
            got = make()
            if len(self.said) > REMEMBERED // 4:
                self.said.clear()
            if len(key) <= 64:
                self.said[key] = got
        return got

    def decoded(self, token: str) -> list[str]:
        """Readings of a token as it stands and without the signs at its ends that may be letters or punctuation."""
        bare = token.rstrip("!").lstrip("!(")
        return [decode(folded(p), self.chars) for p in sorted({token, bare, *bare.split("(")}) if p and looks_disguised(p)]

    def words_of(self, texts: list[str | None]) -> _Words:
        """The words of each text and its restored words."""
        words, disguised = parts([(t or "").lower() for t in texts])
        return _Words.of(*words, [(i, w) for i, d in enumerate(disguised) if d[0] or d[1] for w in self.readings_of(*d)])

    def evidence(self, words: _Words) -> list[list[float]]:
        """What ``summary`` makes of each text's words."""
        found, at = np.zeros(len(words.values)), self.sieve.passed(words)
        found[at] = [self.memory[words.values[i]] for i in at.tolist()]
        return words.summaries(found[words.word])

    def scores(self, texts: list[str | None]) -> list[float]:
        if not self.weight:
            return [self.prior] * len(texts)
        out = []
        for x in self.evidence(self.words_of(texts)):
            z = sum(map(operator.mul, x, self.link))
            out.append(1 / (1 + math.exp(-max(-30.0, min(30.0, z)))))
        return out

    def score(self, text: str | None) -> float:
        return self.scores([text])[0]


def summary(found: list[float], words: int) -> list[float]:
    """The strongest word's evidence, that of the next two, how many words are strong, and how many there are."""
    found.sort(reverse=True)
    return [1.0, found[0] if found else 0.0, sum(found[1:3]), math.log1p(sum(e > 2 for e in found)), math.log1p(words)]


def _weights(toxic: Counter, clean: Counter, total: tuple[int, int], own: set[str]) -> dict[str, float]:
    """Smoothed log-odds of features ``own``; the lower end of an interval, so that rare ones count little."""
    out = {}
    for g in own:
        a, b = toxic[g], clean[g]
        p, q = (a + 0.5) / (total[1] + 1), (b + 0.5) / (total[0] + 1)
        w = math.log(p / q) - math.sqrt(1 / (a + 0.5) + 1 / (b + 0.5))
        if a >= 2 and w > 0:
            out[g] = w
    return out


def _general(words: list[set[str]], labels: list[int]) -> set[str]:
    """Words of toxic rows, and those of their starts that no single word makes up for most of."""
    seen: Counter = Counter()
    for w, y in zip(words, labels):
        if y:
            seen.update(w)
    parts: dict[str, list[int]] = {}
    for w, n in seen.items():
        for g in grams(w)[1:]:
            parts.setdefault(g, []).append(n)
    return {"=" + w for w, n in seen.items() if n >= 2} | {g for g, ns in parts.items() if len(ns) >= 3 and max(ns) <= 0.6 * sum(ns)}


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 0.05) -> np.ndarray:
    beta = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        g = x.T @ (weight * (y - p)) - ridge * beta * np.array([0.0] + [1.0] * (x.shape[1] - 1))
        h = (x * (weight * p * (1 - p))[:, None]).T @ x + ridge * np.eye(x.shape[1])
        step = np.linalg.solve(h, g)
        beta = beta + step
        if np.abs(step).max() < 1e-6:
            break
    return beta


def fit(texts: list[str], labels: list[int], totals: tuple[int, int] | None = None, folds: int = 4) -> Lexicon:
    """Lexicon and link of labelled texts; ``totals``: rows of each label in all, if the texts are a sample by label."""
    n = (labels.count(0), labels.count(1))
    totals = totals or n
    prior = totals[1] / max(1, sum(totals))
    if not n[0] or not n[1]:
        return Lexicon(prior=prior)
    lowered = [t.lower() for t in texts]
    one: dict[str, str] = {}  # equal words and features of all rows are one string
    words = [{one.setdefault(w, w) for w in _WORD.findall(t)} for t in lowered]
    seen: Counter = Counter()
    for w in words:
        seen.update(w)
    chars = CharModel.fit(seen)
    chars_of = Lexicon(chars=chars)
    for w, t in zip(words, lowered):
        w.update(one.setdefault(x, x) for x in chars_of.restored(t))
    lowered.clear()
    own = _general(words, labels)
    of_word = {w: [one.setdefault(g, g) for g in grams(w) if g in own] for w in seen.keys() | set().union(*words)}
    features = [{g for w in ws for g in of_word[w]} for ws in words]
    fold = np.zeros(len(texts), int)
    for v in (0, 1):  # folds by label, so that small ones have both
        at = [i for i, y in enumerate(labels) if y == v]
        fold[at] = np.arange(len(at)) % folds
    counts = [[Counter() for _ in range(folds)] for _ in (0, 1)]
    for f, y, k in zip(features, labels, fold.tolist()):
        counts[y][k].update(f)
    whole = [sum(c, Counter()) for c in counts]
    x, y = np.zeros((len(texts), 5)), np.array(labels, float)
    for k in range(folds):
        left = tuple(n[v] - int(((fold == k) & (y == v)).sum()) for v in (0, 1))
        lex = Lexicon(_weights(whole[1] - counts[1][k], whole[0] - counts[0][k], left, own))
        for i in np.flatnonzero(fold == k):
            x[i] = summary(list(filter(None, map(lex.memory.__getitem__, words[i]))), len(words[i]))
    weight = np.where(y == 1, totals[1] / n[1], totals[0] / n[0])
    weight = weight * len(texts) / weight.sum()
    return Lexicon(_weights(whole[1], whole[0], n, own), tuple(_logistic(x, y, weight).tolist()), prior, chars)


# --------------------------------------------------------------------------------------
# Training on all labelled rows


def _packed(*parts: Iterable[str]) -> bytes:
    return zlib.compress("\n".join(map(" ".join, parts)).encode("utf-8", "surrogatepass"), 1)


def _unpacked(row: bytes) -> list[list[str]]:
    return [x.split(" ") if x else [] for x in zlib.decompress(row).decode("utf-8", "surrogatepass").split("\n")]


def _words_in(rows: list[bytes]) -> _Words:
    """The words of packed rows."""
    said = [zlib.decompress(row).partition(b"\n")[0] for row in rows]
    whole = np.frombuffer(b" ".join(filter(None, said)), np.uint8)
    gaps = np.flatnonzero(whole == 32)
    ends = np.append(gaps, len(whole)) - np.arange(len(gaps) + 1) if len(whole) else gaps
    return _Words.of(whole[whole != 32], ends, np.array([s.count(b" ") + 1 if s else 0 for s in said], np.int64))


def _mapped(rows: DataFrame, of_row: Callable[[bytes], bytes]) -> DataFrame:
    """Training rows (toxic, fold, row) with another ``row``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [of_row(x) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(made, pa.binary())], names=["toxic", "fold", "row"])

    return rows.mapInArrow(run, "toxic int, fold int, row binary")


def _counted(rows: DataFrame) -> DataFrame:
    """(item, toxic, fold, n): in how many training rows a word is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[tuple[int, int], Counter] = {}

        def handed() -> Iterator[pa.RecordBatch]:
            for (y, k), c in counts.items():
                names, n = list(c), list(c.values())
                for i in range(0, len(n), 50_000):
                    part = names[i : i + 50_000]
                    yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([y] * len(part), pa.int32()), pa.array([k] * len(part), pa.int32()), pa.array(n[i : i + 50_000], pa.int64())], names=["item", "toxic", "fold", "n"])
            counts.clear()

        for batch in batches:
            for y, k, row in zip(*(batch.column(i).to_pylist() for i in range(3))):
                counts.setdefault((y, k), Counter()).update(_unpacked(row)[0])
            if sum(map(len, counts.values())) > GATHERED:
                yield from handed()
        yield from handed()

    return rows.mapInArrow(run, "item string, toxic int, fold int, n long")


def _grams_counted(words: DataFrame) -> DataFrame:
    """(gram, n): ``char_grams`` of counted words (item, n)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter = Counter()

        def handed() -> Iterator[pa.RecordBatch]:
            grams, n = list(counts), list(counts.values())
            for i in range(0, len(n), 50_000):
                yield pa.RecordBatch.from_arrays([pa.array(grams[i : i + 50_000], pa.string()), pa.array(n[i : i + 50_000], pa.int64())], names=["gram", "n"])
            counts.clear()

        for batch in batches:
            counts.update(char_grams(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())))
            if len(counts) > GATHERED:
                yield from handed()
        yield from handed()

    return words.mapInArrow(run, "gram string, n long")


def _features_counted(rows: DataFrame, own: pa.Table) -> DataFrame:
    """(item, toxic, fold, n): in how many training rows a feature of ``own`` is."""
    shared = rows.sparkSession.sparkContext.broadcast(_Kept(own))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: _Kept = shared.value
        names, keys, counts = kept.names, [], []

        def summed() -> tuple[np.ndarray, np.ndarray]:
            key, at = np.unique(np.concatenate([np.zeros(0, np.int64), *keys]), return_inverse=True)
            return key, np.bincount(at, np.concatenate([np.zeros(0), *counts]), len(key)).astype(np.int64)

        def handed(key: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
            for i in range(0, len(key), 50_000):
                cell, at = np.divmod(key[i : i + 50_000], len(names))
                yield pa.RecordBatch.from_arrays([names.take(pa.array(at)), pa.array(cell // FOLDS, pa.int32()), pa.array(cell % FOLDS, pa.int32()), pa.array(n[i : i + 50_000])], names=["item", "toxic", "fold", "n"])

        for batch in chunked(batches, "row", 500_000) if len(names) else ():
            words = _words_in(batch.column(2).to_pylist())
            cell = batch.column(0).to_numpy().astype(np.int64) * FOLDS + batch.column(1).to_numpy()
            text, feature = kept.features(words)
            key, n = np.unique(cell[text] * len(names) + feature, return_counts=True)
            keys.append(key)
            counts.append(n)
            if sum(map(len, keys)) > 4 * GATHERED:
                key, n = summed()
                keys, counts = [key], [n]
                if len(key) > GATHERED:
                    yield from handed(key, n)
                    keys, counts = [], []
        yield from handed(*summed())

    return rows.mapInArrow(run, "item string, toxic int, fold int, n long")


def _labelled(labels: DataFrame) -> DataFrame:
    """(doc_id, toxic) of the rows to learn from."""
    known = labels.filter("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.when(F.col("toxic") > 0, 1).otherwise(0)).alias("toxic"))
    return known.filter(crc_mod("doc_id", 5) != 0)


def _perhaps(rows: DataFrame, known: DataFrame, n: int) -> DataFrame:
    """``rows`` without most of those whose doc_id is not among the ``n`` of ``known``, told by one hashed bit each, so that
    few texts are shuffled for the join that decides."""
    size = 1 << max(15, (8 * n - 1).bit_length())
    bit = F.pmod(F.xxhash64("doc_id"), F.lit(size))
    at = lambda df: df.withColumn("_part", F.floor(bit / 32768).cast("int")).withColumn("_bit", (bit % 32768).cast("long"))
    bits = at(known.select("doc_id")).groupBy("_part").agg(F.bitmap_construct_agg("_bit").alias("_bits"))
    byte = F.conv(F.hex(F.substring("_bits", F.floor(F.col("_bit") / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    return at(rows).join(F.broadcast(bits), "_part").filter(F.getbit(byte, (F.col("_bit") % 8).cast("int")) == 1).drop("_part", "_bit", "_bits")


def _train_rows(docs: DataFrame, known: DataFrame, n: int) -> DataFrame:
    """(toxic, fold, row): of every known row the words and disguised tokens of its whole text, once for each distinct text."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").filter("text is not null").filter(crc_mod("doc_id", 5) != 0)
    texts = _perhaps(own, known, n).join(known, "doc_id").select("doc_id", "toxic", "text").distinct()
    texts = texts.select("toxic", F.pmod(F.xxhash64(F.lit("fold"), "doc_id"), F.lit(FOLDS)).cast("int").alias("fold"), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in chunked(batches, "text", 1_000_000):
            lowered = [t.lower() for t in batch.column(2).to_pylist()]
            words, disguised = parts(lowered)
            made = [_packed(w, *d) for w, d in zip(_Words.of(*words).spelled(), disguised)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(made, pa.binary())], names=["toxic", "fold", "row"])

    return texts.mapInArrow(run, "toxic int, fold int, row binary")


def _own_features(toxic_words: DataFrame) -> DataFrame:
    """``_general`` for words (item, n) counted over all toxic rows."""
    ends = F.sequence(F.lit(3), F.least(F.lit(7), F.length("item") - 1))
    starts = toxic_words.filter(F.length("item") > 3).select("n", F.explode(F.transform(ends, lambda k: F.substring(F.col("item"), F.lit(1), k))).alias("start"))
    starts = starts.groupBy("start").agg(F.count("*").alias("words"), F.max("n").alias("most"), F.sum("n").alias("all"))
    whole = toxic_words.filter("n >= 2").select(F.concat(F.lit("="), "item").alias("item"))
    return whole.unionByName(starts.filter(F.col("words") >= 3).filter(F.col("most") <= 0.6 * F.col("all")).select(F.concat(F.lit("^"), "start").alias("item")))


def _fold_weights(counts: DataFrame, rows: dict[tuple[int, int], int]) -> DataFrame:
    """(item, w, w0, w1, ...): ``_weights`` over all folds, and without each of them, where one at least is above zero."""
    part = lambda y, k: F.sum(F.when((F.col("toxic") == y) & (F.col("fold") == k), F.col("n")).otherwise(0)).alias(f"n{y}_{k}")
    cells = counts.groupBy("item").agg(*[part(y, k) for y in (0, 1) for k in range(FOLDS)])
    out = []
    for left in (None, *range(FOLDS)):
        folds = [k for k in range(FOLDS) if k != left]
        b, a = (sum(F.col(f"n{y}_{k}") for k in folds) for y in (0, 1))
        clean, toxic = (sum(rows.get((y, k), 0) for k in folds) for y in (0, 1))
        w = F.log(((a + 0.5) / (toxic + 1)) / ((b + 0.5) / (clean + 1))) - F.sqrt(1 / (a + 0.5) + 1 / (b + 0.5))
        out.append(F.when((a >= 2) & (w > 0), w).otherwise(0.0).alias("w" if left is None else f"w{left}"))
    return cells.select("item", *out).filter(F.greatest("w", *[f"w{k}" for k in range(FOLDS)]) > 0)


class _Kept:
    """A table that is sent to workers; what they make of it stays with it from task to task."""

    def __init__(self, table: pa.Table) -> None:
        self.table = table

    def __getstate__(self) -> dict:
        return {"table": self.table}

    @cached_property
    def names(self) -> pa.Array:
        return self.table.column("item").combine_chunks()

    @cached_property
    def _sieve(self) -> _Sieve:
        return _Sieve(self.names.to_pylist())

    @cached_property
    def _positions(self) -> _Memo:
        """Where the table names a word's features."""
        at = {g: i for i, g in enumerate(self.names.to_pylist())}
        whole = {g[1:]: (i,) for g, i in at.items() if g[0] == "="}
        starts = {g[1:]: i for g, i in at.items() if g[0] == "^"}
        heads = dict.fromkeys((g[:k] for g in starts for k in range(3, len(g))), -1) | starts

        def of_word(word: str) -> tuple[int, ...]:
            got = whole.get(word, ())
            for k in range(3, min(7, len(word) - 1) + 1):
                i = heads.get(word[:k])
                if i is None:
                    break
                if i >= 0:
                    got += (i,)
            return got

        return _Memo(of_word, REMEMBERED // 2)

    def _found(self, words: _Words) -> tuple[np.ndarray, np.ndarray]:
        """How many features of each word the table names, and where."""
        some = self._sieve.passed(words)
        of = [self._positions[words.values[i]] for i in some.tolist()]
        many = np.zeros(len(words.values), np.int64)
        many[some] = [len(x) for x in of]
        return many, np.fromiter(chain.from_iterable(of), np.int64, int(many.sum()))

    @cached_property
    def _weights(self) -> np.ndarray:
        return np.column_stack([self.table.column(f"w{k}").to_numpy() for k in range(FOLDS)])

    def evidence(self, fold: np.ndarray, words: _Words) -> list[list[float]]:
        """What ``summary`` makes of each text's words under the lexicon without the text's fold."""
        many, at = self._found(words)
        table, some = np.zeros((len(many), FOLDS)), many > 0
        if len(at):
            table[some] = np.maximum.reduceat(self._weights[at], (np.cumsum(many) - many)[some])
        return words.summaries(table[words.word, fold[words.text]])

    def features(self, words: _Words) -> tuple[np.ndarray, np.ndarray]:
        """Distinct pairs of a text and a feature that the table names."""
        many, at = self._found(words)
        start, many = (np.cumsum(many) - many)[words.word], many[words.word]
        at = at[np.repeat(start - np.cumsum(many) + many, many) + np.arange(many.sum())]
        return np.divmod(_distinct(np.repeat(words.text, many) * len(self.names) + at), len(self.names))


def _fold_evidence(rows: DataFrame, weights: pa.Table) -> DataFrame:
    """(toxic, x): of every training row the evidence that the other folds' lexicon sees."""
    shared = rows.sparkSession.sparkContext.broadcast(_Kept(weights))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in chunked(batches, "row", 500_000):
            x = shared.value.evidence(batch.column(1).to_numpy(), _words_in(batch.column(2).to_pylist()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(x, pa.list_(pa.float64()))], names=["toxic", "x"])

    return rows.mapInArrow(run, "toxic int, x array<double>")


def _fit_link(evidence: DataFrame, ridge: float = 0.05) -> tuple[float, ...]:
    """``_logistic`` over all rows (toxic, x): tasks add up gradients and curvatures."""
    width = 5
    beta = np.zeros(width)

    def sums(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g, h = np.zeros(width), np.zeros((width, width))
            for batch in batches:
                y = batch.column(0).to_numpy(zero_copy_only=False)
                x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, width)
                p = 1 / (1 + np.exp(-np.clip(x @ at, -30, 30)))
                g += x.T @ (y - p)
                h += (x * (p * (1 - p))[:, None]).T @ x
            yield pa.RecordBatch.from_arrays([pa.array([[*g, *h.ravel()]], pa.list_(pa.float64()))], names=["s"])

        got = np.array([r.s for r in evidence.mapInArrow(run, "s array<double>").collect()]).sum(axis=0)
        return got[:width], got[width:].reshape(width, width)

    for _ in range(50):
        g, h = sums(beta)
        step = np.linalg.solve(h + ridge * np.eye(width), g - ridge * beta * np.array([0.0] + [1.0] * (width - 1)))
        beta = beta + step
        if np.abs(step).max() < 1e-6:
            break
    return tuple(round(float(b), 6) for b in beta)  # tasks' sums may differ in their last digits


def train(docs: DataFrame, labels: DataFrame) -> Lexicon:
    """Fit on the whole texts of all labelled rows whose crc32(doc_id) mod 5 is not 0, as ``fit`` does for texts at hand.

    Texts meet their labels once; from there on rows are their words and disguised tokens, packed. Folds are by hash of doc_id.
    """
    known = _labelled(labels)
    totals = {r.toxic: r["count"] for r in known.groupBy("toxic").count().collect()}
    prior = totals.get(1, 0) / max(1, sum(totals.values()))
    if not totals.get(0) or not totals.get(1):
        return Lexicon(prior=prior)
    rows = cut(_train_rows(docs, known, sum(totals.values())))
    seen = _grams_counted(_counted(rows).groupBy("item").agg(F.sum("n").alias("n"))).groupBy("gram").agg(F.sum("n").alias("n")).toArrow()
    chars = CharModel.of(dict(zip(seen.column("gram").to_pylist(), seen.column("n").to_pylist())))
    shared = docs.sparkSession.sparkContext.broadcast(Lexicon(chars=chars))

    def restored(row: bytes) -> bytes:
        words, spaced, tokens = _unpacked(row)
        return _packed(dict.fromkeys([*words, *shared.value.readings_of(spaced, tokens)])) if spaced or tokens else row

    rows = cut(_mapped(rows, restored))
    cells = {(r.toxic, r.fold): r["count"] for r in rows.groupBy("toxic", "fold").count().collect()}
    if len({y for y, _ in cells}) < 2:
        return Lexicon(prior=prior)
    toxic_words = _counted(rows.filter("toxic = 1")).groupBy("item").agg(F.sum("n").alias("n"))
    counts = _features_counted(rows, _own_features(toxic_words).toArrow())
    weights = _fold_weights(counts, cells).orderBy("item").toArrow()
    x = cut(_fold_evidence(rows, weights))
    link = _fit_link(x.coalesce(1 + sum(cells.values()) // 500_000))
    return Lexicon({g: w for g, w in zip(weights.column("item").to_pylist(), weights.column("w").to_pylist()) if w}, link, prior, chars)


def score_documents(docs: DataFrame, model: Lexicon) -> DataFrame:
    """doc_id and score of every document of ``docs`` (doc_id, text)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex: Lexicon = shared.value
        for batch in chunked(batches, "text", 1_000_000):
            scores = lex.scores(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double")


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score and predicted, with the model learned from the same tables' other rows."""
    out = score_documents(docs, train(docs, labels))
    return out.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, most: float = 0.5) -> DataFrame:
    """The documents that score below ``most``, with the columns they came with."""
    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels))
    return filter_texts(docs, lambda texts: [s < most for s in shared.value.scores(texts)])
