"""Token ids of many texts at once: as the library gives them, without a call for each word."""

import random
import sys
import zlib

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from graphshard.llm import packing, tokens

SAFE = [chr(c) for c in [*range(0x21, 0x7F), *range(0xA1, 0x250)]]
SPACE = list("\t\n\v\f\r ")


@pytest.fixture(scope="module")
def lib():
    return Tokenizer.from_file(tokens.place(tokens.WORD_BPE))


def check(lib, texts):
    got = list(tokens.encoder(tokens.WORD_BPE)(pa.array(texts, pa.string())))
    assert len(got) == len(texts)
    for t, ids in zip(texts, got, strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == lib.encode(t or "", add_special_tokens=False).ids, t


def test_ids_are_the_librarys(lib):
    r = random.Random(7)
    letters = [c for c in SAFE if c.isalpha()]
    words = ["".join(r.choices(letters[:52] if r.random() < 0.7 else letters, k=r.randrange(1, 14))) for _ in range(3000)]
    mixed = ["".join(r.choices(SAFE + SPACE, k=r.randrange(200))) for _ in range(200)]
    prose = ["".join(w + r.choice(["", ",", ".", "'s", "'LL", "42"]) + r.choice(SPACE) for w in r.choices(words, k=120)) for _ in range(60)]
    check(lib, [*mixed, *prose, " ".join(SAFE), *SAFE])


def test_odd_texts_and_steps(lib, monkeypatch):
    odd = [None, "", " ", "\n \t", "a" * 64, "b" * 65, "Ⱥ" * 64 + " " + "é" * 65, "ab" * 5000, "x", "漢字 and more", "one <|endoftext|> two", "\x1cx", "Σας ΑΣ", "İ'S", "x" + "\n" * 5]
    check(lib, [])
    check(lib, [None])
    check(lib, ["漢字"])
    check(lib, odd)
    monkeypatch.setattr(tokens, "STEP", 20)
    monkeypatch.setattr(tokens, "PARTS", 5)
    check(lib, odd + odd[::-1])
    sliced = pa.array(["no", *(t or "" for t in odd)], pa.string()).slice(1, 9)
    assert list(tokens.encoder(tokens.WORD_BPE)(sliced)) == list(tokens.encoder(tokens.WORD_BPE)(pa.array(sliced.to_pylist())))


def test_rare_words_cost_no_call_each(lib):
    r = random.Random(3)
    words = ["".join(r.choices("abcdefghijklmnop", k=9)) for _ in range(20_000)]
    texts = [", ".join(words[i::10]) for i in range(10)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(10), pa.int64()), pa.array(texts)], names=["doc_id", "text"])
    list(packing.pack_partition(iter([batch.slice(0, 0)]), 0, 1 << 20, 64, 64, tokens.WORD_BPE, 2))  # the vocabulary is read
    calls = 0

    def count(frame, event, arg):
        nonlocal calls
        calls += event == "call" or (event == "c_call" and arg is not len)

    sys.setprofile(count)
    try:
        out = list(packing.pack_partition(iter([batch]), 0, 1 << 20, 64, 64, tokens.WORD_BPE, 2))
    finally:
        sys.setprofile(None)
    assert calls < 5_000  # of 20,000 words
    rows = {x["doc_id"]: x for b in out for x in b.to_pylist()}
    for i, t in enumerate(texts):
        ids = np.array([*lib.encode(t, add_special_tokens=False).ids, 2], "<u4")
        assert (rows[i]["length"], rows[i]["ids_crc32"]) == (len(ids), zlib.crc32(ids.tobytes()))
