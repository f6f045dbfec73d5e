"""Language identification by cross-parsing entropy.

For each language a suffix automaton of labelled text recognises all its substrings. A text is parsed greedily
into the longest phrases that occur in the language's text (a symbol that does not occur there is a phrase of its
own); the language that needs the fewest phrases, weighed by what a phrase costs to point at in its text, wins.

The automata are packed: the rows of their transition tables overlap in one array, so a table takes bytes in
proportion to the text it was made of, whatever the number of symbols. All texts of a batch walk them in lockstep.
For that a text is cut into blocks of ``WIDTH`` symbols that are parsed as if a phrase began there; then each block
is parsed again from the state in which the one before it ended, until both parses are in one state, from where
they agree. So the phrases counted are those of the whole text.

Symbols are lower-case letters and marks; every run of other characters is one blank.

Defined cases: a null text, and one without a letter (Unicode category L), is ``und`` with score 0; ties go to the
first language in alphabetic order; without any labelled text every document is ``und``; rows with equal doc_id
are each predicted, and of the texts of one doc_id and language the training sample takes the smallest; other
columns are ignored; an empty table gives no rows. Texts of any length are parsed whole.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import chunked, crc_mod, filter_texts

#: Bounds of the training sample: documents and characters a language, characters taken of one document, and characters in all.
TRAIN_DOCS, TRAIN_CHARS, DOC_CHARS, ALL_CHARS = 64, 24_000, 2_000, 600_000
#: Symbols of one lane of the lockstep parse; no result depends on it.
WIDTH = 256
#: Bytes of text that one step takes, and symbols that one lockstep parse takes.
BATCH, SYMBOLS_AT_ONCE = 2_000_000, 4_000_000
BLANK, MARK, LETTER = 0, 1, 2  # symbols: a run of other characters, and marks and letters of no training text


def kinds() -> np.ndarray:
    """``BLANK``, ``MARK`` or ``LETTER`` for every code point."""
    first = {"L": LETTER, "M": MARK}
    return np.array([first.get(unicodedata.category(chr(c))[0], BLANK) for c in range(0x110000)], np.uint8)


def code_points(text: str) -> np.ndarray:
    """Code points of the lower-case, composed text."""
    return np.frombuffer(unicodedata.normalize("NFC", text).lower().encode("utf-32-le", "surrogatepass"), np.uint32)


def one_blank(syms: np.ndarray) -> np.ndarray:
    """``syms`` with one blank for every run of blanks."""
    blank = syms == BLANK
    return np.delete(syms, np.flatnonzero(blank[1:] & blank[:-1]) + 1)


def suffix_automaton(seq: list[int]) -> list[dict[int, int]]:
    """Transitions of the suffix automaton of ``seq``: for each state the states that symbols lead to."""
    nxt: list[dict[int, int]] = [{}]
    link, length = [-1], [0]
    last = 0
    for c in seq:
        cur = len(nxt)
        nxt.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p != -1 and c not in nxt[p]:
            nxt[p][c] = cur
            p = link[p]
        if p != -1:
            q = nxt[p][c]
            if length[p] + 1 == length[q]:
                link[cur] = q
            else:
                twin = len(nxt)
                nxt.append(dict(nxt[q]))
                link.append(link[q])
                length.append(length[p] + 1)
                while p != -1 and nxt[p].get(c) == q:
                    nxt[p][c] = twin
                    p = link[p]
                link[q] = link[cur] = twin
        last = cur
    return nxt


@dataclass
class Automaton:
    """Packed transitions: state ``s`` goes on with symbol ``c`` to ``target[base[s] + c]`` if ``owner`` there is ``s``.

    The last state, ``dead``, goes nowhere: a phrase starts after it.
    """

    base: np.ndarray
    owner: np.ndarray
    target: np.ndarray
    #: Where a phrase that starts with a symbol is after it; ``dead`` for symbols that do not occur.
    start: np.ndarray

    @property
    def dead(self) -> int:
        return len(self.base) - 1

    @classmethod
    def of(cls, seq: list[int], symbols: int) -> Automaton:
        rows = suffix_automaton(seq)
        owner = np.full(2 * sum(map(len, rows)) + 4 * symbols + 64, -1, np.int32)
        target = np.zeros(len(owner), np.int32)
        base = np.zeros(len(rows) + 1, np.int32)
        low = top = symbols  # the first places that may be free, and that nothing lies behind; bases stay above zero
        for s in sorted(range(len(rows)), key=lambda s: -len(rows[s])):
            row = sorted(rows[s])
            if not row:
                continue
            while owner[low] >= 0:
                low += 1
            at = low - row[0]
            if len(row) > 1:
                own, at = np.array(row), top - row[0]
                for a in (low, max(low, top - 1024)):
                    free = np.flatnonzero(owner[a : min(a + 1024, top)] < 0) + a - row[0]
                    fits = (owner[free[:, None] + own] < 0).all(1)
                    if fits.any():
                        at = int(free[fits.argmax()])
                        break
            base[s] = at
            for c in row:
                owner[at + c], target[at + c] = s, rows[s][c]
            top = max(top, at + row[-1] + 1)
            if top + 2 * symbols >= len(owner):
                owner, target = (np.concatenate([x, np.full(len(x) // 2 + 2 * symbols, -1, np.int32)]) for x in (owner, target))
        start = np.full(symbols, len(rows), np.int32)
        for c, t in rows[0].items():
            start[c] = t
        end = int(base.max()) + symbols
        return cls(base, owner[:end].copy(), target[:end].copy(), start)

    def step(self, state: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The next states, and where a new phrase began."""
        at = self.base[state] + symbol
        stuck = self.owner[at] != state
        return np.where(stuck, self.start[symbol], self.target[at]), stuck


@dataclass
class LanguageModel:
    languages: list[str]
    #: Code point to symbol.
    symbol_of: np.ndarray
    #: Whether a symbol is a letter.
    letter: np.ndarray
    automata: list[Automaton]
    #: Cost of one phrase: the bits that point at a place of the language's text.
    cost: list[float]

    def coded(self, text: str | None) -> np.ndarray:
        """Symbols of a text; a run of characters that are neither letter nor mark is one blank."""
        return one_blank(self.symbol_of[code_points(text or "")])

    def parse(self, syms: np.ndarray, off: np.ndarray, entry: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """[text, language] numbers of phrases that begin in each text, and the states at their ends, from states ``entry``."""
        n = len(off) - 1
        if not len(syms):
            return np.zeros((n, len(self.automata)), np.int64), entry
        size = np.diff(off)
        count = -(-size // WIDTH)
        row = np.repeat(np.arange(n), count)
        nth = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        start = off[:-1][row] + nth * WIDTH
        length = np.minimum(WIDTH, off[1:][row] - start)
        order = np.argsort(-length, kind="stable")
        place = np.empty(len(row), np.int64)
        place[order] = np.arange(len(row))
        before = np.where(nth > 0, place[np.arange(len(row)) - 1], -1)[order]  # the lane of the block before; -1: none
        final = place[np.cumsum(count) - 1]  # of texts that are not empty
        row, start, length = row[order], start[order], length[order]
        live = np.searchsorted(-length, -np.arange(WIDTH), side="left")  # lanes longer than t
        grid = np.zeros((WIDTH, len(row)), syms.dtype)
        for t in range(WIDTH):
            grid[t, : live[t]] = syms[start[: live[t]] + t]
        phrases = np.zeros((n, len(self.automata)), np.int64)
        ends = entry.copy()
        for j, fa in enumerate(self.automata):
            state = np.full(len(row), fa.dead, np.int32)
            made = np.zeros(len(row), np.int32)
            states = np.empty((WIDTH, len(row)), np.int32)
            begun = np.empty((WIDTH, len(row)), np.int16)
            for t in range(WIDTH):
                k = live[t]
                if not k:
                    break
                state[:k], stuck = fa.step(state[:k], grid[t, :k])
                made[:k] += stuck
                states[t, :k], begun[t, :k] = state[:k], made[:k]
            came = np.full(len(row), fa.dead, np.int32)  # the state in which a lane's parse was begun
            own, end = made.copy(), state.copy()
            while True:
                want = np.where(before >= 0, end[before], entry[row, j])
                todo = np.flatnonzero(want != came)
                if not len(todo):
                    break
                came[todo] = want[todo]
                state, fresh = want[todo], np.zeros(len(todo), np.int32)
                for t in range(WIDTH):
                    ended = length[todo] <= t
                    if ended.any():  # the block is over before the parses agree
                        own[todo[ended]], end[todo[ended]] = fresh[ended], state[ended]
                        todo, state, fresh = todo[~ended], state[~ended], fresh[~ended]
                    if not len(todo):
                        break
                    state, stuck = fa.step(state, grid[t, todo])
                    fresh = fresh + stuck
                    met = state == states[t, todo]
                    if met.any():
                        lane = todo[met]
                        own[lane], end[lane] = fresh[met] + made[lane] - begun[t, lane], states[length[lane] - 1, lane]
                        todo, state, fresh = todo[~met], state[~met], fresh[~met]
                own[todo], end[todo] = fresh, state
            phrases[:, j] = np.bincount(row, weights=own, minlength=n).astype(np.int64)
            ends[size > 0, j] = end[final[size > 0]]
        return phrases, ends

    def phrases(self, coded: list[np.ndarray]) -> np.ndarray:
        """[text, language] numbers of phrases."""
        dead = np.array([fa.dead for fa in self.automata], np.int32)
        out = np.zeros((len(coded), len(self.languages)), np.int64)
        at = 0
        while at < len(coded):
            upto, total = at, 0
            while upto < len(coded) and (upto == at or total + len(coded[upto]) <= SYMBOLS_AT_ONCE):
                total += len(coded[upto])
                upto += 1
            part = coded[at:upto]
            entry = np.tile(dead, (len(part), 1))
            if len(part) == 1 and total > SYMBOLS_AT_ONCE:  # one very long text goes by parts
                for i in range(0, total, SYMBOLS_AT_ONCE):
                    piece = part[0][i : i + SYMBOLS_AT_ONCE]
                    more, entry = self.parse(piece, np.array([0, len(piece)]), entry)
                    out[at] += more[0]
            else:
                out[at:upto], _ = self.parse(np.concatenate(part), np.concatenate([[0], np.cumsum([len(c) for c in part])]), entry)
            at = upto
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """Language and score of each text; ``und`` and 0 for null and for texts without a letter."""
        coded = [self.coded(t) for t in texts]
        has = [bool(self.letter[c].any()) for c in coded]
        if not self.languages or not any(has):
            return ["und"] * len(texts), [0.0] * len(texts)
        bits = self.phrases(coded) * np.array(self.cost)
        best = bits.argmin(1)
        # Share of the evidence a character: bits are evened out over the text, so long texts do not all score 1.
        size = np.maximum(1, np.array([len(c) for c in coded]))[:, None]
        x = np.exp(-(bits - bits.min(1, keepdims=True)) * 12 / size)
        score = x[np.arange(len(texts)), best] / x.sum(1)
        return [self.languages[b] if ok else "und" for b, ok in zip(best.tolist(), has)], [float(s) if ok else 0.0 for s, ok in zip(score, has)]


def fit(texts: dict[str, list[str]], chars: int = TRAIN_CHARS, total: int = ALL_CHARS) -> LanguageModel:
    """Automata of up to ``chars`` symbols a language, the same number for each; all their symbols are told apart."""
    kind = kinds()
    joined = {lang: code_points(" ".join(texts[lang])) for lang in sorted(texts)}
    joined = {k: v for k, v in joined.items() if (kind[v] == LETTER).any()}
    seen = np.unique(np.concatenate([np.zeros(0, np.uint32), *joined.values()]))
    seen = seen[kind[seen] != BLANK]
    symbol_of = kind.astype(np.int32)
    symbol_of[seen] = np.arange(len(seen)) + LETTER + 1
    letter = np.concatenate([[False, False, True], kind[seen] == LETTER])
    model = LanguageModel([], symbol_of.astype(np.min_scalar_type(len(letter))), letter, [], [])
    share = min(chars, total // max(1, len(joined)))
    for lang, points in joined.items():
        syms = one_blank(symbol_of[points])[:share]
        model.languages.append(lang)
        model.automata.append(Automaton.of(syms.tolist(), len(letter)))
        model.cost.append(float(np.log2(len(syms) + 2)))
    return model


def train(docs: DataFrame, docs_a_lang: int = TRAIN_DOCS) -> LanguageModel:
    """Fit on a bounded sample of the labelled rows whose crc32(doc_id) mod 5 is not 0.

    Of each language ``docs_a_lang`` documents are taken by smallest hash, one of each of as many hash
    classes, and ``DOC_CHARS`` characters of each.
    """
    rows = docs.filter(crc_mod("doc_id", 5) != 0).filter("lang is not null and text is not null")
    mark = F.xxhash64(F.lit("langid"), F.col("doc_id"))
    picks = rows.groupBy("lang", F.pmod(mark, F.lit(docs_a_lang)).alias("class")).agg(F.min(mark).alias("mark")).select("mark")
    marks = [r.mark for r in picks.collect()]
    if not marks:
        return fit({})
    got = rows.filter(mark.isin(marks)).select("lang", F.substring("text", 1, DOC_CHARS).alias("text"), mark.alias("mark"))
    texts: dict[str, list[str]] = {}
    for r in sorted(got.groupBy("lang", "mark").agg(F.min("text").alias("text")).collect(), key=lambda r: (r.lang, r.mark)):
        texts.setdefault(r.lang, []).append(r.text)
    return fit(texts)


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred and score of every document of ``docs`` (doc_id, text)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in chunked(batches, "text", BATCH):
            langs, scores = shared.value.predict(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def language_of(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred and score, with the model learned from the same table's other rows."""
    return identify(docs, train(docs)).select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "lang_pred", "score")


def keep_known_language(docs: DataFrame, least: float = 0.0) -> DataFrame:
    """The documents whose language is told with a score of ``least`` or more, with the columns they came with."""
    shared = docs.sparkSession.sparkContext.broadcast(train(docs))
    return filter_texts(docs, lambda texts: [p != "und" and s >= least for p, s in zip(*shared.value.predict(texts))])
