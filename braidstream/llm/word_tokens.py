"""Token ids of a word-level BPE vocabulary, exactly as the tokenizers library gives them.

The vocabulary lower-cases, drops white space and splits a text into words before any merge, so
the ids of a text are the ids of its words one after another. Texts in the Latin-1 range, where lower
case and the split are plain, are taken a batch at a time in array operations:

1. character classes give the places where words start and end;
2. a word of up to 16 bytes is its own key of two 64-bit numbers, looked up in a direct-mapped
   table of fixed size whose entries point into a bounded array of ids;
3. words that the table lacks are encoded by ranks, with a blank in the place of the word-end mark, and entered.

Encoding by ranks joins any two neighbours that together are a piece, lowest id first. It equals the
merge list if ids follow the merges' order and every piece is reached from its own bytes: a piece that
lies between two boundaries has then been built by its own merge (tested over the whole vocabulary).

Any other text, and any that holds the opening of a special token or a zero character, goes to the
library whole. Memory is bounded by ``SLOTS``, ``ARENA`` and ``BLOCK``, whatever the corpus holds.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import tiktoken
from tokenizers import Tokenizer

WORD_END = "</w>"
#: Entries of the table, ids kept before it starts anew, bytes of a word in the table.
SLOTS, ARENA, LONGEST = 1 << 20, 1 << 22, 16
#: Characters that are taken at a time.
BLOCK = 1 << 19
#: The vocabulary's classes of Latin-1 characters, and its contractions.
SPACES = "\t\n\x0b\x0c\r \x85\xa0"
NUMBERS = "0123456789²³¹¼½¾"
SHORT, LONG = "stmd", ("re", "ve", "ll")
SPACE, LETTER, NUMBER, OTHER = range(4)
APOSTROPHE, BLANK = ord("'"), ord(" ")


def _kinds() -> np.ndarray:
    out = np.full(256, OTHER, np.uint8)
    for code in range(256):
        char = chr(code)
        out[code] = SPACE if char in SPACES else NUMBER if char in NUMBERS else LETTER if char.isalpha() else OTHER
    return out


KIND = _kinds()
#: Masks of the first n bytes of a 64-bit number.
FIRST = np.array([(1 << (8 * n)) - 1 for n in range(9)], np.uint64)


def plain(text: str) -> bool:
    """Latin-1 text without the opening of a special token and without zero characters."""
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return False
    return "<|" not in text and "\0" not in text


def word_places(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and length of every word of lower-case Latin-1 ``codes`` that end in three blanks or more."""
    kind = KIND[codes]
    last = kind != SPACE
    last[:-1] &= (kind[1:] != kind[:-1]) | (kind[:-1] == NUMBER)
    at = np.flatnonzero(codes == APOSTROPHE)
    at = at[np.where(at > 0, kind[at - 1], SPACE) != OTHER]  # the others belong to a run of symbols
    if len(at):
        first, second = codes[at + 1], codes[at + 2]
        one = np.isin(first, np.frombuffer(SHORT.encode(), np.uint8))
        two = np.zeros(len(at), bool)
        for a, b in LONG:
            two |= (first == ord(a)) & (second == ord(b))
        last[at[one | two]] = False
        last[at[one] + 1] = True
        last[at[two] + 2] = True
    ends = np.flatnonzero(last)
    before = np.ones(len(codes), bool)
    before[1:] = (kind[:-1] == SPACE) | last[:-1]
    starts = np.flatnonzero(before & (kind != SPACE))
    return starts, ends + 1 - starts


def blocks(codes: np.ndarray) -> Iterator[tuple[int, int]]:
    """Bounds of blocks of about ``BLOCK`` that end after white space; one longer word makes a longer block."""
    at = 0
    while at < len(codes):
        end = at + BLOCK
        if end >= len(codes):
            end = len(codes)
        elif len(gaps := np.flatnonzero(KIND[codes[at:end]] == SPACE)):
            end = at + int(gaps[-1]) + 1
        else:
            while end < len(codes) and not len(gaps := np.flatnonzero(KIND[codes[end : end + BLOCK]] == SPACE)):
                end += BLOCK
            end = end + int(gaps[0]) + 1 if end < len(codes) else len(codes)
        yield at, end
        at = end


def word_keys(codes: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The first and second eight bytes of every word; ``codes`` end in 16 bytes or more that belong to no word."""
    wide = codes.astype(np.uint64)
    for step in (1, 2, 4):
        shifted = wide[step:] << np.uint64(8 * step)
        wide = wide[: len(shifted)] | shifted
    high = wide[np.minimum(starts + 8, len(wide) - 1)] & FIRST[np.clip(sizes - 8, 0, 8)]
    return wide[starts] & FIRST[np.minimum(sizes, 8)], high


def spread(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """All places of ranges, one range after another."""
    ends = np.cumsum(sizes)
    return np.repeat(starts - (ends - sizes), sizes) + np.arange(int(ends[-1]) if len(ends) else 0)


class WordTable:
    """A direct-mapped table from words to their ids: a new word takes the place of the old one in its slot."""

    def __init__(self):
        self.low, self.high = np.zeros(SLOTS, np.uint64), np.zeros(SLOTS, np.uint64)
        self.start, self.size = np.zeros(SLOTS, np.int32), np.zeros(SLOTS, np.int32)
        self.ids, self.used = np.empty(ARENA, "<u4"), 0

    def slots(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        mixed = (low ^ (high * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xD6E8FEB86659FD93)
        return ((mixed ^ (mixed >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - SLOTS.bit_length() + 1)

    def make_room(self) -> None:
        if self.used > ARENA // 2:
            self.low[:] = 0
            self.ids, self.used = np.empty(ARENA, "<u4"), 0

    def append(self, ids: np.ndarray) -> int:
        """Keep ids; the place of the first."""
        at, self.used = self.used, self.used + len(ids)
        if self.used > len(self.ids):
            self.ids = np.concatenate([self.ids[:at], ids])
        else:
            self.ids[at : self.used] = ids
        return at

    def enter(self, slot: np.ndarray, low: np.ndarray, high: np.ndarray, start: np.ndarray, size: np.ndarray) -> None:
        holder = np.empty(SLOTS, np.int64)
        holder[slot] = np.arange(len(slot))
        own = holder[slot] == np.arange(len(slot))  # one word for each slot
        for column, values in ((self.low, low), (self.high, high), (self.start, start), (self.size, size)):
            column[slot[own]] = values[own]


def _byte_of() -> dict[str, int]:
    """The byte that each character of a byte-level vocabulary stands for."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


def rank_encoder(vocabulary: dict[str, int]) -> tiktoken.Encoding:
    """The vocabulary's pieces as bytes, with a blank as the word-end mark, ranked by id."""
    byte_of = _byte_of()
    ranks = {bytes(map(byte_of.__getitem__, p.removesuffix(WORD_END))) + b" " * p.endswith(WORD_END): i for p, i in vocabulary.items() if not p.startswith("<|")}
    return tiktoken.Encoding("words", pat_str="[^ ]+ ", mergeable_ranks=ranks, special_tokens={})


class WordTokenizer:
    def __init__(self, path: str):
        self.library = Tokenizer.from_file(path)
        self.library.no_padding()
        self.library.no_truncation()
        vocabulary = self.library.get_vocab(with_added_tokens=False)
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        for piece, i in vocabulary.items():
            self.ends[i] = piece.endswith(WORD_END)
        self.by_rank = rank_encoder(vocabulary)._core_bpe.encode_to_tiktoken_buffer
        self.table = WordTable()

    def whole(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def ids_of(self, words: str) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words that each end in a blank, one after another, and how many each has."""
        ids = np.frombuffer(self.by_rank(words, set()), np.uint32)
        cuts = np.flatnonzero(self.ends[ids]) + 1
        return ids, np.diff(cuts, prepend=0)

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers."""
        simple = [i for i, t in enumerate(texts) if plain(t)]
        found = dict(zip(simple, self._together([texts[i].lower() for i in simple])))
        return [found[i] if i in found else self.whole(t) for i, t in enumerate(texts)]

    def _together(self, texts: list[str]) -> list[bytes]:
        """The same for plain lower-case texts, in blocks of bounded size."""
        codes = np.frombuffer("".join(f"{t}\n" for t in texts).encode("latin-1"), np.uint8)
        ends = np.cumsum([len(t) + 1 for t in texts])
        ids, total, cuts = [np.empty(0, "<u4")], 0, [0]
        for a, b in blocks(codes):
            raw, starts, counted = self._block(codes[a:b])
            inside = ends[(ends > a) & (ends <= b)] - a
            cuts += (total + counted[np.searchsorted(starts, inside)]).tolist()
            ids.append(raw)
            total += len(raw)
        whole = np.concatenate(ids)
        return [whole[a:b].tobytes() for a, b in zip(cuts, cuts[1:])]

    def _block(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of a block, where its words start, and how many ids come before each word and after the last."""
        codes = np.concatenate([codes, np.full(LONGEST + 8, BLANK, np.uint8)])
        starts, sizes = word_places(codes)
        low, high = word_keys(codes, starts, sizes)
        table = self.table
        table.make_room()
        slot = table.slots(low, high)
        lacking = (table.low[slot] != low) | (table.high[slot] != high) | (sizes > LONGEST)
        place, count = table.start[slot], table.size[slot]
        new = np.flatnonzero(lacking)
        if len(new):
            letters = codes[spread(starts[new], sizes[new] + 1)]
            letters[np.cumsum(sizes[new] + 1) - 1] = BLANK
            ids, numbers = self.ids_of(letters.tobytes().decode("latin-1"))
            if len(numbers) != len(new):
                raise ValueError("a word's ids have more or less than one word end")
            place[new] = table.append(ids) + np.cumsum(numbers) - numbers
            count[new] = numbers
            short = new[sizes[new] <= LONGEST]
            table.enter(slot[short], low[short], high[short], place[short], count[short])
        return table.ids[spread(place, count)], starts, np.concatenate([[0], np.cumsum(count, dtype=np.int64)])


@cache
def tokenizer(path: str) -> WordTokenizer:
    """The worker's tokenizer of a vocabulary file."""
    return WordTokenizer(path)
