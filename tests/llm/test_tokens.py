"""Tokenisers and packing against the public library."""

import hashlib
import zlib

import numpy as np
from hyperclust import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from hyperclust.llm import bpe
from hyperclust.llm.bpe import ByteBpe, decode_documents, encode_documents, round_trip_digests
from hyperclust.llm.packing import WordBpe, pack

BYTE, WORD = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
TEXTS = ["", "hello<|endoftext|>world 's IT'S  x\n\n y\t\tz", "日本語 test ñ́ 😀😀", "a" * 3000, "!!" * 400, "1²3¼ ÀÉß µº ª×÷ x¬!'s it's a'b _ __", "ĮİIı <|startoftext|> x", "\x00\x1f\x85 z"]

byte, word = ByteBpe(BYTE), WordBpe(WORD)
byte_library, word_library = Tokenizer.from_file(BYTE), Tokenizer.from_file(WORD)


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


@pytest.mark.parametrize("text", TEXTS)
def test_ids(text):
    want = byte_library.encode(text, add_special_tokens=False).ids
    assert byte.encode(text) == want
    assert byte.decode(want) == byte_library.decode(want, skip_special_tokens=False) == text
    assert np.frombuffer(word.encode(text), "<u4").tolist() == word_library.encode(text, add_special_tokens=False).ids


@settings(max_examples=150, deadline=None)
@given(st.text(max_size=60))
def test_any_text(text):
    want = byte_library.encode(text, add_special_tokens=False).ids
    back = byte_library.decode(want, skip_special_tokens=False)
    assert byte.encode(text) == want
    assert byte.digest(text) == (len(want), sha(",".join(map(str, want))), sha(back))
    assert np.frombuffer(word.encode(text), "<u4").tolist() == word_library.encode(text, add_special_tokens=False).ids


def test_forced_boundaries_lie_in_no_token():
    for fragments in (byte.fragments("größe, naïve! 日本".encode()),):
        for left, right in zip(fragments, fragments[1:], strict=False):
            assert not any(left[-1:] + right[:1] in token for token in list(byte.ids)[:5000])


def test_pieces_met_again_are_not_merged_anew(monkeypatch):
    monkeypatch.setattr(bpe, "_REMEMBERED", 4)
    few, merged = ByteBpe(BYTE), []
    piece = few.piece
    monkeypatch.setattr(few, "piece", lambda text: merged.append(text) or piece(text))
    for other in "abcdefghijkl":
        text = f"often {other}{other}x"
        assert few.encode(text) == byte_library.encode(text, add_special_tokens=False).ids
        assert len(few.known) + len(few.known.older) <= 8
    assert merged.count("often") == 1 and len(merged) == 13


def test_documents_round_trip(spark):
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate([*TEXTS, None])], "doc_id long, text string, id string")
    back = {r["id"]: r["text"] for r in decode_documents(encode_documents(df, BYTE), BYTE).collect()}
    assert back == {i: t or "" for i, t in enumerate([*TEXTS, None])}
    for r in round_trip_digests(df, BYTE).collect():
        ids = byte_library.encode(back[r["id"]], add_special_tokens=False).ids
        want = (len(ids), sha(",".join(map(str, ids))), sha(byte_library.decode(ids, skip_special_tokens=False)))
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == want
    assert round_trip_digests(df.where("false"), BYTE).isEmpty()


def test_packing(spark):
    texts = [*TEXTS, None, "long words here " * 700]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    ids = {i: np.array([*word_library.encode(t or "", add_special_tokens=False).ids, 2], "<u4") for i, t in enumerate(texts)}
    rows = pack(df, WORD, window=256).collect()
    for i, a in ids.items():
        own = sorted((r["start"], r["length"], bytes(r["ids"])) for r in rows if r["id"] == i)
        assert b"".join(x for *_, x in own) == a.tobytes() and all(r["doc_tokens"] == len(a) for r in rows if r["id"] == i)
    total = sum(map(len, ids.values()))
    for s in range(-(-total // 256)):
        held = sorted((r["offset"], r["length"]) for r in rows if r["sequence_id"] == s)
        assert [o for o, _ in held] == [sum(n for _, n in held[:k]) for k in range(len(held))]
        assert sum(n for _, n in held) == min(256, total - 256 * s)
    assert zlib.crc32(rows[0]["ids"]) >= 0
    assert pack(df.where("false"), WORD).isEmpty()
