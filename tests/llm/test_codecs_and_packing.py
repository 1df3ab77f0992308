import hashlib
import zlib

import numpy as np
from braidstream import _tokenizer_assets
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from braidstream.llm import best_fit_pack as pack
from braidstream.llm import piece_codec, word_tokens
from braidstream.llm.catalog import QUERIES

PIECES, WORDS = _tokenizer_assets.path("piece_bpe_32k.model"), _tokenizer_assets.path("word_bpe_49k.json")
ANY = st.text(alphabet=st.one_of(st.sampled_from("aeiou rstnl  \n▁'.,!0Éß中é\u0301"), st.characters(codec="utf-8")), max_size=60)


@settings(max_examples=200, deadline=None)
@given(st.lists(ANY, max_size=5))
def test_pieces_equal_the_library(texts):
    model = piece_codec.encoder(PIECES)
    ids, wrong = model.encode(texts)
    want = model.library.encode(texts, add_bos=True, add_eos=True) if texts else []
    assert [np.frombuffer(x, "<u4").tolist() for x in ids] == want
    assert wrong == 0


def test_agenda_of_many_and_of_one_agree():
    """Chunks merged in step against each chunk's own heap, unknown symbols and ties included."""
    model = piece_codec.encoder(PIECES)
    rnd = np.random.default_rng(8)
    letters = list("abcdehinorst▁ththeing.,é中\U0001f600")
    chunks = ["▁the▁", "▁internationalization", "a", "▁", "▁ththththththththththe", *("".join(rnd.choice(letters, rnd.integers(1, 24))) for _ in range(400))]
    ids, sizes, unknown = model.merge_many(chunks)
    ends = np.cumsum(sizes)
    for chunk, size, end, strange in zip(chunks, sizes, ends, unknown):
        pieces = model._agenda(list(chunk))
        assert len(pieces) == size and strange == any(p not in model.ids for p in pieces)
        assert [model.ids.get(p, -1) for p in pieces] == ids[end - size : end].tolist()
    assert model.merge_many([])[0].tolist() == []


def test_pair_table():
    keys = np.random.default_rng(1).permutation(1 << 20)[:5000].astype(np.int64)
    table = piece_codec.PairTable(keys, np.arange(5000, dtype=np.int32))
    assert (table.find(keys) == np.arange(5000)).all()
    assert (table.find(np.array([1 << 21, -2, 1 << 40])) == -1).all()


def test_piece_query(spark, docs, odd):
    library = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    rows = {r["doc_id"]: r for r in piece_codec.round_trip(docs(odd), PIECES, keep=True).collect()}
    for i, t in enumerate(odd):
        ids = library.encode(t or "", add_bos=True, add_eos=True)
        assert rows[i]["ids"] == ids and rows[i]["n_tokens"] == len(ids)
        assert rows[i]["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert rows[i]["decoded_sha256"] == hashlib.sha256(library.decode(ids).encode()).hexdigest()
    assert piece_codec.round_trip(docs([]), PIECES).count() == 0


@settings(max_examples=200, deadline=None)
@given(st.lists(ANY, max_size=5))
def test_words_equal_the_library(texts):
    model = word_tokens.tokenizer(WORDS)
    assert model.encode(texts) == [model.whole(t) for t in texts]


def test_every_latin_character_equals_the_library():
    model = word_tokens.tokenizer(WORDS)
    texts = [f"{a}{chr(c)}{b}" for c in range(256) for a, b in (("", ""), ("x", "y"), ("'", "s "))]
    assert model.encode(texts) == [model.whole(t) for t in texts]


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(1, 20), min_size=1, max_size=40))
def test_best_fit_and_bounds(sizes):
    x = np.array(sizes)
    bins = pack.best_fit(x, 20)
    filled = np.bincount(bins, weights=x)
    assert filled.max() <= 20 and filled.min() > 0
    assert pack.lower_bound(x, 20) <= bins.max() + 1
    offsets = pack.offsets(bins, x)
    for b in range(bins.max() + 1):
        inside = sorted(zip(offsets[bins == b], x[bins == b]))
        at = 0
        for o, n in inside:
            assert o == at
            at += n


def test_bound_beats_volume():
    assert pack.lower_bound(np.array([11] * 5), 20) == 5
    assert pack.lower_bound(np.array([7] * 6), 20) == 3


def check_packing(rows, texts, capacity):
    tokenizer = Tokenizer.from_file(WORDS)
    ids = {i: tokenizer.encode(t or "", add_special_tokens=False).ids + [0] for i, t in texts.items()}
    for r in rows:
        part = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert r["start"] == r["piece"] * capacity and 0 < len(part) == r["length"] <= capacity
        assert zlib.crc32(np.array(part, "<u4").tobytes()) == r["ids_crc32"]
    assert sum(r["length"] for r in rows) == sum(map(len, ids.values()))
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= capacity
    return len(by)


def test_packing(spark, docs, odd):
    texts = [*odd, "a b c " * 2000]
    rows = pack.pack(docs(texts), WORDS, 64).collect()
    check_packing(rows, dict(enumerate(texts)), 64)
    assert pack.pack(docs([]), WORDS, 64).count() == 0


def test_exchange_rounds(spark, docs, monkeypatch):
    """Small groups force several partitions and both exchange rounds."""
    monkeypatch.setattr(pack, "GROUP_PIECES", 40)
    texts = {i: "w " * (5 + (i * 37) % 23) for i in range(300)}
    rows = pack.pack(docs(list(texts.values())), WORDS, 32).collect()
    bins = check_packing(rows, texts, 32)
    assert bins >= pack.lower_bound(np.array([r["length"] for r in rows]), 32)


def test_words_of_any_length_and_a_full_table(monkeypatch):
    """Words longer than the table's, clashes in few slots, and a full array of ids change nothing."""
    monkeypatch.setattr(word_tokens, "SLOTS", 8)
    monkeypatch.setattr(word_tokens, "ARENA", 64)
    monkeypatch.setattr(word_tokens, "BLOCK", 37)
    model = word_tokens.WordTokenizer(WORDS)
    rnd = np.random.default_rng(3)
    letters = list("abcdefghij'1! é")
    for _ in range(30):
        texts = ["".join(rnd.choice(letters, rnd.integers(0, 80))) for _ in range(5)]
        assert model.encode(texts) == [model.whole(t) for t in texts]


def test_every_piece_is_reached_from_its_bytes():
    """What encoding by ranks rests on: ids follow the merges, and each piece's own merges lead to it."""
    import json

    model = json.load(open(WORDS))["model"]
    ids = model["vocab"]
    merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
    rank = {pair: n for n, pair in enumerate(merges)}
    made = [ids[a + b] for a, b in merges]
    assert made == sorted(made) and all(ids[a] < ids[a + b] > ids[b] for a, b in merges)
    for a, b in merges:
        parts = [*(a + b).removesuffix("</w>")]
        if (a + b).endswith("</w>"):
            parts[-1] += "</w>"
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: rank.get((parts[i], parts[i + 1]), len(merges)))
            assert (parts[best], parts[best + 1]) in rank, a + b
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        assert parts == [a + b]


def test_certificate(spark, small, docs):
    packed = QUERIES["op10_best_fit_pack"](spark, small)
    row = pack.certificate(packed).first()
    sizes = np.array([r["length"] for r in packed.select("length").collect()])
    assert row["bound"] == pack.lower_bound(sizes, 2048) >= -(-sizes.sum() // 2048)
    assert row["sequences"] == packed.select("sequence_id").distinct().count() and 0 <= row["gap"] <= 1 + 0.01 * row["bound"]
    empty = pack.certificate(pack.pack(docs([]), WORDS, 64), 64).first()
    assert (empty["sequences"], empty["bound"], empty["gap"]) == (0, 0, 0)


def test_whole_tables(spark, small):
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    check_packing(QUERIES["op10_best_fit_pack"](spark, small).collect(), texts, 2048)
    library = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    for r in QUERIES["op8_piece_codec"](spark, small).collect():
        ids = library.encode(texts[r["doc_id"]] or "", add_bos=True, add_eos=True)
        assert r["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest() and r["n_corrected"] == 0
