"""Language identification by cross-parsing entropy.

For each language a suffix automaton holds a bounded amount of labelled text (both bounds are
parameters). A text is parsed against each automaton into phrases: the longest match from the
current place, then anew from the place where it ended. The fewer phrases a text needs for its
length, the closer it is to the language; phrase counts are normalised by the symbols parsed.

A transition that an automaton lacks ends a phrase and starts the next one from the initial
state, so every automaton can be completed to a table with one entry for each state and symbol,
whose sign tells whether a phrase ended. Texts are folded to symbol numbers (letters in lower
case, other characters as one blank between words) and cut into blocks of ``BLOCK`` symbols, each parsed afresh;
all blocks of a batch advance in step, one table look-up for each symbol and language.

Defined results: the prediction of a text that is null or has no letter is ``und`` with score 0;
equal phrase counts go to the language first in the alphabet; with nothing to learn from, every
prediction is ``und``; very long texts are parsed whole, block by block; empty tables give no rows; repeated rows
each give their row; language, source and id are never read for a prediction, nor are other columns. ``keep_known``
returns the columns of its input as they are, whatever their names.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from braidstream.llm.common import crc_of_id, map_batches, releasable

#: Defaults of ``train``: labelled characters that a language's automaton holds at most, documents drawn for it, about, and characters of one that are read.
SAMPLE_CHARS, SAMPLE_DOCS, LONGEST_SAMPLE = 24_000, 60, 20_000
BLOCK = 1_024
FOLDS, HELD = 4, 2
UNDETERMINED = "und"
#: Score under which ``keep_known`` lets a document go.
LEAST_SCORE = 0.001
_RANGE = 1 << 40


def folded(text: str) -> np.ndarray:
    """Code points of the text: letters in lower case, every run of others as one blank (zero)."""
    low = text.lower()
    codes = np.frombuffer(low.encode("utf-32-le", "surrogatepass"), "<u4")
    letters = LETTER[np.minimum(codes, len(LETTER) - 1)]
    wide = codes >= len(LETTER) - 1
    if wide.any():
        letters = letters.copy()
        letters[wide] = [chr(c).isalpha() for c in codes[wide].tolist()]
    codes = np.where(letters, codes, 0)
    keep = np.ones(len(codes), bool)
    keep[1:] = (codes[1:] != 0) | (codes[:-1] != 0)
    return codes[keep]


LETTER = np.array([chr(c).isalpha() for c in range(0x3000)] + [False])


def suffix_automaton(symbols: list[int]) -> list[dict[int, int]]:
    """Transitions of the suffix automaton of a sequence; state 0 is initial."""
    step: list[dict[int, int]] = [{}]
    link, length = [-1], [0]
    last = 0
    for s in symbols:
        state = len(step)
        step.append({})
        link.append(0)
        length.append(length[last] + 1)
        at = last
        while at >= 0 and s not in step[at]:
            step[at][s] = state
            at = link[at]
        if at >= 0:
            to = step[at][s]
            if length[at] + 1 == length[to]:
                link[state] = to
            else:
                copy = len(step)
                step.append(dict(step[to]))
                link.append(link[to])
                length.append(length[at] + 1)
                while at >= 0 and step[at].get(s) == to:
                    step[at][s] = copy
                    at = link[at]
                link[to] = link[state] = copy
        last = state
    return step


class Parser:
    """Completed automata of all languages over one alphabet."""

    def __init__(self, texts: dict[str, str]):
        self.languages = sorted(texts)
        parts = {lang: folded(texts[lang]) for lang in self.languages}
        letters = np.unique(np.concatenate([*parts.values(), np.zeros(1, np.uint32)]))
        self.width = len(letters) + 1  # the last symbol is any letter that no language has
        self.number = np.full(0x3001, self.width - 1, np.int32)
        self.number[letters[letters < 0x3000]] = np.flatnonzero(letters < 0x3000)
        self.far = {int(c): i for i, c in enumerate(letters.tolist()) if c >= 0x3000}
        self.tables = [self._complete(suffix_automaton(self._symbols(parts[lang]).tolist())) for lang in self.languages]

    def _symbols(self, codes: np.ndarray) -> np.ndarray:
        out = self.number[np.minimum(codes, 0x3000)]
        if self.far and (codes >= 0x3000).any():
            out = np.array([self.far.get(c, v) for c, v in zip(codes.tolist(), out.tolist())], np.int32)
        return out

    def _complete(self, step: list[dict[int, int]]) -> np.ndarray:
        """Entries are the next state times the alphabet's size; negative where a phrase ended.

        One state more than the automaton has stands for a symbol that the language lacks: a phrase
        of its own, which any next symbol ends. The initial state is left at once and never entered again.
        """
        lone = len(step) * self.width
        first = np.full(self.width, lone, np.int32)
        for s, to in step[0].items():
            first[s] = to * self.width
        table = np.tile(-first - 1, (len(step) + 1, 1)).astype(np.int32)
        for state, moves in enumerate(step):
            for s, to in moves.items():
                table[state, s] = to * self.width
        table[0] = first
        return table.reshape(-1)

    def phrases(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Phrase counts by text and language, and the symbols of each text."""
        coded = [self._symbols(folded(t)) for t in texts]
        sizes = np.array([len(c) for c in coded], np.int64)
        counts = np.zeros((len(texts), len(self.languages)), np.int64)
        owner = np.repeat(np.arange(len(texts)), -(-sizes // BLOCK))
        if not len(owner):
            return counts, sizes
        pieces = [c[i : i + BLOCK] for c in coded for i in range(0, len(c), BLOCK)]
        lengths = np.array([len(p) for p in pieces])
        order = np.argsort(-lengths, kind="stable")
        grid = np.zeros((BLOCK, len(pieces)), np.int32)
        for column, i in enumerate(order.tolist()):
            grid[: lengths[i], column] = pieces[i]
        active = np.searchsorted(-lengths[order], -np.arange(1, lengths.max() + 1), side="right")
        for k, table in enumerate(self.tables):
            state = np.zeros(len(pieces), np.int32)
            ends = np.ones(len(pieces), np.int64)  # the last phrase of a block ends with it
            for t, n in enumerate(active.tolist()):
                to = table[state[:n] + grid[t, :n]]
                ended = to < 0
                ends[:n] += ended
                state[:n] = np.where(ended, -to - 1, to)
            np.add.at(counts[:, k], owner[order], ends)
        return counts, sizes

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        """Language and score; the score is the share of phrases saved against the next language."""
        has_letter = [any(map(str.isalpha, t)) for t in texts]
        counts, sizes = self.phrases([t if has else "" for t, has in zip(texts, has_letter)])
        names, scores = [], []
        for row, has, size in zip(counts.tolist(), has_letter, sizes.tolist()):
            if not has or not self.languages:
                names.append(UNDETERMINED)
                scores.append(0.0)
                continue
            rates = [n / size for n in row]
            best = min(range(len(rates)), key=rates.__getitem__)
            rest = min((r for i, r in enumerate(rates) if i != best), default=1.0)
            names.append(self.languages[best])
            scores.append(min(1.0, max(0.0, 1 - rates[best] / rest)))
        return names, scores


@lru_cache(maxsize=1)
def parser(texts: tuple[tuple[str, str], ...]) -> Parser:
    """The worker's parser of the given learning texts; only these few kilobytes travel with tasks."""
    return Parser(dict(texts))


releasable(__name__, parser.cache_clear)


def shared(texts: list[str], most: int) -> str:
    """Pieces of all texts, ``most`` characters together: what short ones leave goes to the longer ones."""
    sizes, left = [0] * len(texts), most
    for n, i in enumerate(sorted(range(len(texts)), key=lambda i: len(texts[i]))):
        sizes[i] = min(len(texts[i]), left // (len(texts) - n))
        left -= sizes[i]
    return "".join(f"{t[:size]}\n" for t, size in zip(texts, sizes))


def train(docs: DataFrame, usable=None, characters: int = SAMPLE_CHARS, documents: int = SAMPLE_DOCS, longest: int = LONGEST_SAMPLE) -> tuple[tuple[str, str], ...]:
    """A bounded text for every language: pieces of about ``documents`` texts, drawn by a hash at a rate from the language's
    count, ``characters`` together and ``longest`` of each at most."""
    usable = crc_of_id(FOLDS) != HELD if usable is None else usable
    known = docs.filter(F.col("lang").isNotNull() & usable & F.col("text").isNotNull())
    counts = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    rate = F.lit(0)
    for lang, n in sorted(counts.items()):
        rate = F.when(F.col("lang") == lang, F.lit(min(_RANGE, int(_RANGE * documents / n)))).otherwise(rate)
    drawn = known.filter(F.pmod(F.xxhash64("doc_id", F.lit("language")), F.lit(_RANGE)) < rate).select("doc_id", "lang", F.substring("text", 1, longest).alias("text"))
    texts: dict[str, list[str]] = {}
    for row in drawn.toArrow().sort_by("doc_id").to_pylist():
        texts.setdefault(row["lang"], []).append(row["text"])
    return tuple(sorted((lang, shared(t, characters)) for lang, t in texts.items()))


def identify(docs: DataFrame, texts: tuple[tuple[str, str], ...], id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """``doc_id, held_out, lang_pred, score`` for every document."""

    def make():
        model = parser(texts)

        def work(rows: dict[str, list]) -> dict[str, list]:
            names, scores = model.predict([t or "" for t in rows[text_column]])
            return {"doc_id": rows[id_column], "lang_pred": names, "score": scores}

        return work

    out = map_batches(docs, [id_column, text_column], "doc_id long, lang_pred string, score double", make)
    return out.select("doc_id", (crc_of_id(FOLDS) == HELD).alias("held_out"), "lang_pred", "score")


def keep_known(docs: DataFrame, texts: tuple[tuple[str, str], ...], text_column: str = "text") -> DataFrame:
    """``docs`` without those whose language cannot be told, or only by less than ``LEAST_SCORE``."""
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)

    def make():
        model = parser(texts)

        def work(rows: dict[str, list]) -> dict[str, list]:
            names, scores = model.predict([t or "" for t in rows[text_column]])
            kept = [i for i, (name, s) in enumerate(zip(names, scores)) if name != UNDETERMINED and s >= LEAST_SCORE]
            return {name: [column[i] for i in kept] for name, column in rows.items()}

        return work

    return map_batches(docs, docs.columns, schema, make)
