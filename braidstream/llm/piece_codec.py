"""Encoding and decoding with a merge-type SentencePiece vocabulary.

The encoder is our own: an agenda of adjacent symbol pairs, the pair whose merged piece has the
highest score first, the leftmost of equal ones, until no adjacent pair forms a piece. No piece
of the vocabulary holds a word mark after another symbol (checked when the model is read; if one
does, whole texts are the unit), so no merge crosses the start of a run of word marks and a text
falls into independent chunks. Where also no piece has a letter before another kind of symbol, and some
symbols never stand before a letter within a piece, chunks end there, too. Chunks are encoded once and kept in a bounded table per Python
worker. In every Arrow batch all chunks that are new to the worker are also encoded by the
sentencepiece library; a chunk on which the two differ takes the library's ids and is counted in
``n_corrected``, so the result equals the library's for every text.

Symbols outside the vocabulary fall back to byte pieces. Decoding is the library's.

Defined results: a null text counts as empty: it has the begin and end ids and decodes to the
empty string; empty tables give no rows; repeated rows each give their row; very long chunks use
a heap, so that their cost stays near-linear, and very long texts are encoded whole; pairs of equal score merge from
the left; other columns are never read, whatever their names.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import struct
from functools import cache

import numpy as np
import sentencepiece
from pyspark.sql import DataFrame

from braidstream.llm.common import map_batches, releasable

#: The word mark; a symbol that stands in no piece, put before chunks without a mark when the library encodes them; and letters.
MARK, LEAD, LETTER = "▁", "\n", r"[^\W\d_²³¹]"
#: Chunks kept per Python worker before the table starts anew.
KEPT_CHUNKS = 800_000
#: Chunks of up to this many symbols are merged many at a time, each scanning for its best pair; longer ones keep a heap.
SCAN_LIMIT = 24


INFINITE = float("inf")


def packed(ids: list[int]) -> bytes:
    """Ids as little-endian unsigned 32-bit integers."""
    return struct.pack(f"<{len(ids)}I", *ids)


class PairTable:
    """From pairs of symbols, as one number, to the symbol they form: open addressing in arrays."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(4, (4 * len(keys)).bit_length())
        self.keys, self.values = np.full(1 << self.bits, -1, np.int64), np.full(1 << self.bits, -1, np.int32)
        left, step = np.arange(len(keys)), 0
        while len(left):
            slot = self._slot(keys[left], step)
            holder = np.full(len(self.keys), -1, np.int64)
            holder[slot] = np.arange(len(left))
            own = (self.keys[slot] < 0) & (holder[slot] == np.arange(len(left)))
            self.keys[slot[own]], self.values[slot[own]] = keys[left[own]], values[left[own]]
            left, step = left[~own], step + 1

    def _slot(self, keys: np.ndarray, step: int) -> np.ndarray:
        mixed = (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)
        return ((mixed + np.uint64(step)) & np.uint64(len(self.keys) - 1)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The symbol of each pair, -1 for pairs that form none."""
        out = np.full(len(keys), -1, np.int32)
        left, step = np.arange(len(keys)), 0
        while len(left):
            slot = self._slot(keys[left], step)
            held = self.keys[slot]
            same = held == keys[left]
            out[left[same]] = self.values[slot[same]]
            left, step = left[~same & (held >= 0)], step + 1
        return out


class PieceEncoder:
    """A vocabulary with its merge scores and the agenda over symbol pairs."""

    def __init__(self, path: str):
        self.library = sentencepiece.SentencePieceProcessor(model_file=path)
        ids = range(self.library.get_piece_size())
        special = [i for i in ids if self.library.is_control(i) or self.library.is_unknown(i) or self.library.is_byte(i)]
        self.ids = {self.library.id_to_piece(i): i for i in ids}
        byte_ids = [self.ids[f"<0x{b:02X}>"] for b in range(256)]
        for i in special:
            self.ids.pop(self.library.id_to_piece(i))
        self.cost = {p: -self.library.get_score(i) for p, i in self.ids.items()}
        self.packed = {p: packed([i]) for p, i in self.ids.items()}
        self.byte_ids = [packed([i]) for i in byte_ids]
        self.bos, self.eos = self.library.bos_id(), self.library.eos_id()
        self.lead = len(self.library.encode(LEAD)) if self.library.encode(LEAD)[-1:] == [byte_ids[ord(LEAD)]] else 0
        self.splits = re.compile(self._pattern(), re.DOTALL)
        self.known: dict[str, bytes] = {}
        self._index()

    def _index(self) -> None:
        """Symbols as numbers: all pieces, and single symbols that stand in pieces without being one."""
        symbols = [*self.cost, *sorted({c for p in self.cost for c in p} - self.cost.keys())]
        self.number = {p: i for i, p in enumerate(symbols)}
        self.single = np.full(0x110000, -1, np.int32)  # by code point
        for p, i in self.number.items():
            if len(p) == 1:
                self.single[ord(p)] = i
        self.id_of = np.array([self.ids.get(p, -1) for p in symbols], np.int64)
        self.cost_of = np.array([*(self.cost.get(p, INFINITE) for p in symbols), INFINITE])  # the last is for -1
        parts = [(self.number[p[:k]], self.number[p[k:]], self.number[p]) for p in self.cost for k in range(1, len(p)) if p[:k] in self.number and p[k:] in self.number]
        a, b, to = np.array(parts or np.zeros((0, 3)), np.int64).T
        self.pairs = PairTable(a * len(symbols) + b, to)

    def _joined(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The symbol that two neighbours form, -1 if none; unknown symbols (-1) form none."""
        return self.pairs.find(np.where((a < 0) | (b < 0), -2, a.astype(np.int64) * len(self.id_of) + b))

    def merge_many(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The agenda on many chunks in step: ids one chunk after another (-1 for unknown symbols), and how many each has; the
        third tells chunks with unknown symbols. All chunks of a length merge their own best pair, the leftmost of equal ones,
        and go on with a symbol less."""
        lengths = np.array([len(c) for c in chunks])
        known = self.single[np.frombuffer("".join(chunks).encode("utf-32-le", "surrogatepass"), "<u4")]
        first = np.cumsum(lengths) - lengths
        sizes, found = np.zeros(len(chunks), np.int64), {}
        for length in np.unique(lengths).tolist():
            rows = np.flatnonzero(lengths == length)
            symbols = known[first[rows][:, None] + np.arange(length)]
            to = self._joined(symbols[:, :-1].ravel(), symbols[:, 1:].ravel()).reshape(len(rows), length - 1)
            while len(rows):
                cost = self.cost_of[to]
                best = cost.argmin(axis=1) if to.shape[1] else np.zeros(len(rows), np.int64)
                here = np.arange(len(rows))
                going = cost[here, best] < INFINITE if to.shape[1] else np.zeros(len(rows), bool)
                if not going.all():
                    done = ~going
                    sizes[rows[done]] = symbols.shape[1]
                    found.setdefault(symbols.shape[1], []).append((rows[done], symbols[done]))
                    rows, symbols, to, best = rows[going], symbols[going], to[going], best[going]
                    here = np.arange(len(rows))
                    if not len(rows):
                        break
                symbols[here, best] = to[here, best]
                keep = np.ones(symbols.shape, bool)
                keep[here, best + 1] = False
                symbols = symbols[keep].reshape(len(rows), -1)
                keep = np.ones(to.shape, bool)
                keep[here, best] = False
                to = to[keep].reshape(len(rows), -1)
                for side in (-1, 0):  # the pairs left and right of the new symbol
                    at = best + side
                    ok = np.flatnonzero((at >= 0) & (at < to.shape[1]))
                    to[ok, at[ok]] = self._joined(symbols[ok, at[ok]], symbols[ok, at[ok] + 1])
        ids = np.empty(int(sizes.sum()), np.int64)
        start = np.cumsum(sizes) - sizes
        for size, parts in found.items():
            for rows, symbols in parts:
                ids[start[rows][:, None] + np.arange(size)] = np.where(symbols < 0, -1, self.id_of[symbols])
        unknown = np.zeros(len(chunks), bool)
        np.logical_or.at(unknown, np.repeat(np.arange(len(chunks)), sizes), ids < 0)
        return ids, sizes, unknown

    def _pattern(self) -> str:
        """Chunks of a text: no piece of the vocabulary holds the last symbol of one and the first of the next."""
        if any(MARK in p.lstrip(MARK) for p in self.cost):
            return ".+"
        pairs = {(a, b) for p in self.cost for a, b in zip(p, p[1:]) if a != MARK}
        is_letter = {c: bool(re.fullmatch(LETTER, c)) for pair in pairs for c in pair}
        if any(is_letter[a] and not is_letter[b] for a, b in pairs) or not self.lead or any(LEAD in p for p in self.cost):
            return f"{MARK}*[^{MARK}]+|{MARK}+"
        other = rf"(?:(?!{LETTER})[^{MARK}])"
        joining = "".join(sorted({re.escape(a) for a, b in pairs if not is_letter[a] and is_letter[b]}))
        joined = f"(?:{other}*[{joining}])?" if joining else ""
        return f"{MARK}*(?:{joined}{LETTER}+|{other}+)|{MARK}+"

    def _agenda(self, symbols: list[str]) -> list[str]:
        cost, n = self.cost.get, len(symbols)
        before, after = list(range(-1, n - 1)), [*range(1, n), -1]
        heap: list[tuple[float, int, int, str]] = []

        def offer(left: int, right: int) -> None:
            if left >= 0 and right >= 0:
                pair = symbols[left] + symbols[right]
                if (c := cost(pair)) is not None:
                    heapq.heappush(heap, (c, left, right, pair))

        for i in range(n - 1):
            offer(i, i + 1)
        while heap:
            _, left, right, pair = heapq.heappop(heap)
            if not symbols[left] or after[left] != right or symbols[left] + symbols[right] != pair:
                continue  # one of the two has been merged meanwhile
            symbols[left], symbols[right] = pair, ""
            after[left] = follow = after[right]
            if follow >= 0:
                before[follow] = left
            offer(before[left], left)
            offer(left, follow)
        return [s for s in symbols if s]

    def chunk_ids(self, chunk: str) -> bytes:
        """The ids of a chunk as little-endian bytes."""
        return b"".join([self.packed.get(p) or self.fallback(p) for p in self._agenda(list(chunk))])

    def fallback(self, symbol: str) -> bytes:
        return b"".join([self.byte_ids[b] for b in symbol.encode()])

    def chunks(self, text: str) -> list[str]:
        return self.splits.findall(MARK + text.replace(" ", MARK)) if text else []

    def learn(self, batch: list[list[str]]) -> int:
        """Encode the batch's new chunks, check them against the library; how many differed."""
        if len(self.known) > KEPT_CHUNKS:
            self.known.clear()
        fresh = list(set().union(*batch) - self.known.keys())
        if not fresh:
            return 0
        wrong = 0
        short = [c for c in fresh if len(c) <= SCAN_LIMIT]
        ids, sizes, unknown = self.merge_many(short)
        raw, ends = ids.astype("<u4").tobytes(), (4 * np.cumsum(sizes)).tolist()
        for chunk, strange, a, b in zip(short, unknown.tolist(), [0, *ends], ends):
            self.known[chunk] = self.chunk_ids(chunk) if strange else raw[a:b]
        for chunk in fresh:
            if len(chunk) > SCAN_LIMIT:
                self.known[chunk] = self.chunk_ids(chunk)
        for some in ([c for c in fresh if c[0] == MARK and len(c) > 1], [c for c in fresh if c[0] != MARK]):
            # a lone mark cannot be given to the library as a text
            marked = bool(some) and some[0][0] == MARK
            texts = [c[1:].replace(MARK, " ") if marked else LEAD + c for c in some]
            skip = 0 if marked else self.lead
            for chunk, theirs in zip(some, self.library.encode(texts, num_threads=1)):
                theirs = packed(theirs[skip:] if skip else theirs)
                if self.known[chunk] != theirs:
                    wrong += 1
                    self.known[chunk] = theirs
        return wrong

    def encode(self, texts: list[str]) -> tuple[list[bytes], int]:
        """Ids of each text with begin and end ids, as little-endian bytes, and the number of corrected chunks."""
        first, last = packed([self.bos]), packed([self.eos])
        batch = [self.chunks(t) for t in texts]
        wrong = self.learn(batch)
        known = self.known.__getitem__
        return [b"".join((first, *map(known, chunks), last)) for chunks in batch], wrong

    def decode(self, ids: list[bytes]) -> list[str]:
        return self.library.decode([np.frombuffer(x, "<u4").tolist() for x in ids], num_threads=1) if ids else []


@cache
def encoder(path: str) -> PieceEncoder:
    """The worker's encoder of a vocabulary file."""
    return PieceEncoder(path)


releasable(__name__, encoder.cache_clear)


def round_trip(docs: DataFrame, model_path: str, id_column: str = "doc_id", text_column: str = "text", keep: bool = False) -> DataFrame:
    """Encode and decode every text.

    Gives the number of ids, digests of ids and decoded text, and with ``keep`` also the ids and
    the decoded text themselves.
    """
    extra = ", ids array<int>, decoded string" if keep else ""
    schema = f"doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string, n_corrected long{extra}"

    def make():
        model = encoder(model_path)

        def work(rows: dict[str, list]) -> dict[str, list]:
            texts = [t or "" for t in rows[text_column]]
            ids, wrong = model.encode(texts)
            decoded = model.decode(ids)
            out = {
                "doc_id": rows[id_column],
                "n_tokens": [len(x) // 4 for x in ids],
                "ids_sha256": [hashlib.sha256(x).hexdigest() for x in ids],
                "decoded_sha256": [hashlib.sha256(x.encode()).hexdigest() for x in decoded],
                "n_corrected": [wrong] + [0] * (len(ids) - 1),
            }
            return out | ({"ids": [np.frombuffer(x, "<u4").tolist() for x in ids], "decoded": decoded} if keep else {})

        return work

    return map_batches(docs, [id_column, text_column], schema, make)
