"""Toxicity by compression distance to two zstandard dictionaries.

Both dictionaries come from zstandard's trainer. The ordinary one is trained on windows of ordinary labelled
text. Of toxic labelled text, most of which is ordinary too, the windows count that stand in different
contexts in toxic documents significantly more often than in ordinary ones, each tested by itself; the toxic
dictionary is trained on their occurrences. Its own part holds whole windows in the trainer's order, those that the
trainer left out or cut first, and the ordinary dictionary's content follows, so both compress ordinary text alike
and only what is particular to toxic text tells them apart.

A text is folded to lower-case words, and every word makes short windows: first its shortest beginning, and if the
toxic dictionary matches all of that, the whole word and its beginnings, each before a fixed tail that both dictionaries hold (zstandard stores a window that hardly shrinks
as it is, and looks for no match in its last bytes). Windows of several words are worse, figures in the README. The
margin of a window is the gain of the toxic dictionary in bytes, less twice what it leaves unmatched; a word has
the largest of its windows' margins. Margins of short windows recur, so each worker keeps bounded tables of them.
A document's score is a logistic curve of its largest margin and the number of words over the
threshold. Ordinary words of the sample that a first threshold catches are added to the ordinary content. The
threshold is the one of the best F1 on a part of the sample (one of ``PARTS``) that the dictionaries have not seen.

Defined results: a null text counts as empty and scores like a text without a toxic window;
without usable toxic labels every score is 0; very long texts are scored whole, words beyond ``LONGEST_WORD``
letters in pieces; empty tables give no rows; repeated rows each give
their row; labels, language, source and id are never part of a score, and other columns are never read.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from dataclasses import dataclass, replace
from functools import lru_cache
from math import exp, lgamma, log, log1p

import numpy as np
import zstandard
from pyspark.sql import DataFrame

from braidstream.llm.common import crc_of_id, map_batches, releasable
from braidstream.llm.labelled import sample

#: Documents of a class in the sample, about, and characters of one at most; both bound what the driver holds.
SAMPLE_PER_CLASS, LONGEST_SAMPLE = 1_500, 40_000
WINDOW, LEVEL = 8, 3
#: Longer words are cut, so that a window's length stays bounded.
LONGEST_WORD = 64
#: Both together stay under 4,096 and the ordinary part over 2,048, so that every toxic match has an offset of the same cost.
ORDINARY_BYTES, HARMLESS_BYTES, TOXIC_BYTES = 2_200, 600, 1_200
#: Segment and match length of the trainer on toxic windows, which are short, and windows that the ordinary one is trained on at most.
SEGMENT, MATCH, MOST_WINDOWS = 12, 8, 40_000
#: Ends a window that is a word's beginning.
OPEN = "*"
#: Lengths of word beginnings that are looked at, and margins kept per worker.
BEGINNINGS = range(4, 11)
KEPT_MARGINS = 500_000
#: Particular units: this many documents and different words before them, significantly more than this ratio of toxic to ordinary frequency, at this rate of false discoveries.
LEAST_DOCUMENTS, LEAST_RATIO, DISCOVERY = 3, 1.0, 0.001
#: Parts of the sample, of which one is for the threshold; folds of all rows, and the held-out one.
PARTS = 3
FOLDS, HELD = 5, 0
TOXIC_FROM = 0.5
NOTHING = -30.0
#: Lengths of the tails behind a window. Their matches take different bits, so the mean over them shows parts of a byte.
TAILS, TAIL_END = (32, 38, 44, 56), -16
#: A window that the toxic dictionary leaves so many bytes of has no margin.
UNMATCHED = 1

WORD = re.compile(rf"[^\W\d_]{{1,{LONGEST_WORD}}}")


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def windows(words: list[str]) -> list[bytes]:
    return [f" {' '.join(words[i : i + WINDOW])} ".encode() for i in range(0, len(words), WINDOW)]


@lru_cache(maxsize=1 << 16)
def units(word: str) -> tuple[str, ...]:
    """The word with its end, and its beginnings with a mark that no word has."""
    return (f"{word} ", *(word[:k] + OPEN for k in BEGINNINGS if k <= len(word)))


def unlikely(hits: int, misses: int, share: float) -> float:
    """Chance of ``hits`` or more toxic documents among ``hits + misses``, each toxic with probability ``share``."""
    n = hits + misses
    logs = [lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1) + k * log(share) + (n - k) * log1p(-share) for k in range(hits, n + 1)]
    return min(1.0, sum(map(exp, logs)))


def significant(counts: dict[str, tuple[int, int]], share: float) -> list[str]:
    """Units whose toxic and ordinary documents pass the test at a false-discovery rate of ``DISCOVERY`` (step-up)."""
    ranked = sorted((unlikely(hits, misses, share), u) for u, (hits, misses) in counts.items())
    last = max((n for n, (p, _) in enumerate(ranked, 1) if p <= DISCOVERY * n / len(ranked)), default=0)
    return [u for _, u in ranked[:last]]


def contrast(toxic: list[list[str]], ordinary: list[list[str]]) -> list[str]:
    """Words and word beginnings particular to toxic documents, in the order in which they cover those documents.

    Every unit that stands behind different words, as in copies of one text it does not, is tested by
    itself: its toxic against its ordinary documents. What is frequent elsewhere decides nothing, so rare
    kinds stay. Then the unit comes next that adds most, where a document counts less the more
    units it has already, and all counts less the more ordinary documents have the unit.
    """
    documents: Counter[str] = Counter()
    common: Counter[str] = Counter()
    for counter, texts in ((documents, toxic), (common, ordinary)):
        for words in texts:
            counter.update({u for w in set(words) for u in units(w)})
    ratio = len(toxic) / max(1, len(ordinary))
    contexts: dict[str, set[str]] = {u: set() for u, n in documents.items() if n >= LEAST_DOCUMENTS and n > LEAST_RATIO * ratio * common[u]}
    for words in toxic:
        for before, word in zip(["", *words], words):
            for unit in units(word):
                if unit in contexts:
                    contexts[unit].add(before)
    counts = {u: (documents[u], common[u]) for u, c in contexts.items() if len(c) >= LEAST_DOCUMENTS}
    share = LEAST_RATIO * ratio / (1 + LEAST_RATIO * ratio)
    found = significant(counts, share)
    return covering(found, toxic, {u: 1 + common[u] * 5 * ratio for u in found})


def covering(found: list[str], toxic: list[list[str]], cost: dict[str, float]) -> list[str]:
    """``found`` in greedy order of cover; a unit that a longer one holds stands back for it."""
    having: dict[str, list[int]] = {u: [] for u in found}
    for i, words in enumerate(toxic):
        for unit in {u for w in set(words) for u in units(w)} & having.keys():
            having[unit].append(i)
    hits = np.zeros(len(toxic))
    chosen: list[str] = []
    left = {u: np.array(i) for u, i in having.items()}
    while left:
        best = max(sorted(left), key=lambda u: (np.sum(1 / (1 + hits[left[u]]) ** 2) / cost[u], len(u)))
        hits[left.pop(best)] += 1
        chosen.append(best)
        left = {u: i for u, i in left.items() if not best.startswith(u.removesuffix(OPEN))}
    return chosen


def within(found: list[str], size: int) -> list[str]:
    """The first units that fit into ``size`` bytes, each with a blank before it."""
    ends = np.cumsum([1 + len(u.encode()) for u in found])
    return found[: int(np.searchsorted(ends, size, side="right"))]


def trained(samples: list[bytes], size: int, **parameters: int) -> bytes:
    """Content of a dictionary: zstandard's choice without the tables before it, or all there is if that is too little to train on."""
    try:
        made = zstandard.train_dictionary(2 * size, samples, **parameters).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[-size:]
    return made[made.index(START) + len(START) :][-size:]


#: Fixed value: the three offsets that end the tables of a trained dictionary.
START = b"".join(n.to_bytes(4, "little") for n in (1, 4, 8))


def toxic_content(particular: list[str], toxic: list[list[str]]) -> bytes:
    """The toxic dictionary's own part: trained on the windows that passed, one occurrence for each document."""
    occurrences = []
    for words in toxic:
        own = {u for w in set(words) for u in units(w)}
        occurrences += [f" {u}".encode() for u in particular if u in own]
    content = trained(occurrences, TOXIC_BYTES, k=SEGMENT, d=MATCH)
    held = {u: content.find(f" {u}".encode()) for u in particular}  # whole windows only: the trainer also keeps parts
    order = sorted(particular, key=lambda u: (held[u], -particular.index(u)))
    return b"".join(f" {u}".encode() for u in order)


@dataclass(frozen=True)
class Dictionaries:
    toxic: bytes
    ordinary: bytes
    least: tuple[int, ...] = ()
    threshold: float = 0.0


@lru_cache(maxsize=2)
def compressors(toxic: bytes, ordinary: bytes):
    """The worker's two compressors; their dictionaries are digested once."""
    out = []
    for content in (ordinary, toxic + ordinary):
        parameters = zstandard.ZstdCompressionParameters.from_level(LEVEL, source_size=64, dict_size=len(content), strategy=zstandard.STRATEGY_LAZY, min_match=4, search_log=5, write_checksum=0, write_content_size=0, write_dict_id=0)
        dictionary = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        dictionary.precompute_compress(compression_params=parameters)
        out.append(zstandard.ZstdCompressor(dict_data=dictionary, compression_params=parameters).compress)
    return out


def tails(model: Dictionaries) -> list[bytes]:
    return [model.ordinary[TAIL_END - n : TAIL_END] for n in TAILS]


class Margins:
    """Margins of words under a model, whatever they begin with."""

    def __init__(self, model: Dictionaries):
        self.model, self.words, self.units, self.stems = model, {}, {}, {}
        self.ordinary, self.toxic = compressors(model.toxic, model.ordinary)
        self.tails = tails(model)

    def held(self, start: str) -> bool:
        """Whether the toxic dictionary matches all of ``start``, the least that a longer window of the word needs."""
        if (found := self.stems.get(start)) is None:
            found = self.stems[start] = len(self.toxic(f" {start}".encode() + self.tails[0])) - self.model.least[0] < UNMATCHED
        return found

    def gain(self, unit: str) -> float:
        """Bytes that the toxic dictionary saves on a unit, less twice those beyond a full match; the mean over the tails."""
        window = f" {unit}".encode()
        if len(self.toxic(window + self.tails[0])) - self.model.least[0] >= UNMATCHED:
            return NOTHING
        total = 0
        for tail, full in zip(self.tails, self.model.least):
            size = len(self.toxic(window + tail))
            total += len(self.ordinary(window + tail)) - size - 2 * max(0, size - full)
        return total / len(self.tails)

    def margin(self, word: str) -> float:
        if not self.held(word[: BEGINNINGS[0]]):
            return NOTHING
        if (best := self.words.get(word)) is None:
            best = self.words[word] = max(map(self.unit_margin, units(word)))
        return best

    def unit_margin(self, unit: str) -> float:
        if (found := self.units.get(unit)) is None:
            found = self.gain(unit)
            if unit.endswith(OPEN):  # beginnings recur among words
                self.units[unit] = found
        return found

    def of(self, text: str | None) -> list[float]:
        for kept in (self.words, self.units, self.stems):
            if len(kept) > KEPT_MARGINS:
                kept.clear()
        return [self.margin(w) for w in words_of(text)]


@lru_cache(maxsize=2)
def measured(model: Dictionaries) -> Margins:
    """The worker's table for a model."""
    return Margins(model)


releasable(__name__, measured.cache_clear)


def margins(text: str | None, model: Dictionaries) -> list[float]:
    """Margins of a text's words."""
    return measured(model).of(text)


def best_threshold(values: list[float], labels: list[int], weights: list[float]) -> float:
    """The cut between two values that has the best F1 for rows of these weights."""
    order = sorted(zip(values, labels, weights), reverse=True)
    positive = sum(w for y, w in zip(labels, weights) if y)
    hits = taken = 0.0
    best, cut = -1.0, 0.0
    for n, (value, label, weight) in enumerate(order, 1):
        hits += label * weight
        taken += weight
        following = order[n][0] if n < len(order) else value - 1
        if following < value and (f1 := 2 * hits / (taken + positive)) > best:
            best, cut = f1, (value + following) / 2 if following > NOTHING else value - 0.5
    return cut


def learned(texts: list[str], labels: list[int], weights: list[float]) -> Dictionaries | None:
    """Dictionaries of a sample, with a threshold for the sample itself."""
    toxic = [words_of(t) for t, y in zip(texts, labels) if y == 1]
    ordinary = [words_of(t) for t, y in zip(texts, labels) if y == 0]
    particular = contrast(toxic, ordinary)
    if not particular:
        return None
    particular = within(particular, TOXIC_BYTES)
    samples = [w for words in ordinary for w in windows(words)]
    content = trained(samples[:: -(-len(samples) // MOST_WINDOWS) or 1], ORDINARY_BYTES)
    excerpts = toxic_content(particular, toxic)
    model = calibrated(Dictionaries(excerpts, content), particular, texts, labels, weights)
    found = measured(model)
    colliding = Counter(w for words in ordinary for w in set(words) if found.margin(w) >= model.threshold)
    if not colliding:
        return model
    harmless = b""
    for word in sorted(colliding, key=lambda w: (-colliding[w], w)):  # whole words, the most frequent first
        if len(harmless) + len(word.encode()) < HARMLESS_BYTES:
            harmless += f" {word}".encode()
    return calibrated(Dictionaries(excerpts, harmless + content), particular, texts, labels, weights)


def fit(texts: list[str], labels: list[int], weights: list[float] | None = None) -> Dictionaries | None:
    """Dictionaries of most rows, threshold of those kept apart; a row's weight is how many documents of its class it stands for."""
    weights = weights or [1.0] * len(texts)
    apart = [zlib.crc32((t or "").encode()) % PARTS == 0 for t in texts]  # copies of a text stay together
    if len({y for y, a in zip(labels, apart) if a}) < 2:
        return learned(texts, labels, weights)
    some, rest = ([[v for v, a in zip(column, apart) if a == same] for column in (texts, labels, weights)] for same in (False, True))
    if (model := learned(*some)) is None:
        return learned(texts, labels, weights)
    values = [max(margins(t, model), default=NOTHING) for t in rest[0]]
    return replace(model, threshold=best_threshold(values, *rest[1:]))


def calibrated(model: Dictionaries, particular: list[str], texts: list[str], labels: list[int], weights: list[float]) -> Dictionaries:
    """The model with the size of a full match and the best threshold on the sample."""
    toxic = compressors(model.toxic, model.ordinary)[1]
    sizes = [[len(toxic(f" {u}".encode() + tail)) for tail in tails(model)] for u in particular]
    model = replace(model, least=tuple(int(n) for n in np.median(sizes, axis=0)))
    values = [max(margins(t, model), default=NOTHING) for t in texts]
    return replace(model, threshold=best_threshold(values, labels, weights))


def toxicity(text: str | None, model: Dictionaries | None) -> float:
    if model is None:
        return 0.0
    found = margins(text, model)
    over = max(found, default=NOTHING) - model.threshold
    hits = sum(m >= model.threshold for m in found)
    return float(1 / (1 + np.exp(-np.clip(over + np.log(max(hits, 1)), -30, 30))))


def train(docs: DataFrame, labels: DataFrame, usable=None) -> Dictionaries | None:
    usable = crc_of_id(FOLDS) != HELD if usable is None else usable
    rows = sample(docs, labels, "toxic", SAMPLE_PER_CLASS, usable, LONGEST_SAMPLE).orderBy("doc_id").toArrow()
    return fit(*(rows[c].to_pylist() for c in ("text", "label", "weight")))


def score(docs: DataFrame, model: Dictionaries | None, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every document."""

    def make():
        def work(rows: dict[str, list]) -> dict[str, list]:
            values = [toxicity(t, model) for t in rows[text_column]]
            return {"doc_id": rows[id_column], "score": values, "predicted": [int(v >= TOXIC_FROM) for v in values]}

        return work

    out = map_batches(docs, [id_column, text_column], "doc_id long, score double, predicted int", make)
    return out.select("doc_id", (crc_of_id(FOLDS) == HELD).alias("held_out"), "score", "predicted")
