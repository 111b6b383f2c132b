import hashlib
import random
import zlib

import numpy as np
import pytest
from tokenizers import Tokenizer

from patternlens.llm import bpe, token_files, word_table
from patternlens.llm.common import default_tokenizer, documents
from tests.conftest import SMALL

ODD = ["", " ", "   a  b\n\n c\t", "a" * 3000, "<|endoftext|>x<|endoftext|>", "it's I'll x'ser 'sx ''s 're 'vex don't !'s", "½² ٣٤ Ⅷ", "日本語🎉🎉", "a\x1cb \x1f c", "a\x85b​c  d᠎e", "a\xa0\xa0b﻿c", "abab" * 300, "\x00\x01", "é́ ß"]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(default_tokenizer())


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(3)
    letters = "ab c'd1éslrevtm\n\t  ½²本🎉.!'' "
    return ODD + ["".join(rng.choice(letters) for _ in range(rng.randint(0, 80))) for _ in range(1500)]


def test_words_are_the_patterns(texts):
    for t in texts:
        cp = np.frombuffer(t.encode("utf-32-le"), "<u4")
        starts = word_table.word_starts(cp, np.array([0, len(t)])).tolist()
        assert [t[i:j] for i, j in zip(starts, [*starts[1:], len(t)][: len(starts)], strict=True)] == bpe.WORDS.findall(t)
    whole = "".join(texts)
    at = np.cumsum([0] + [len(t) for t in texts])
    starts = word_table.word_starts(np.frombuffer(whole.encode("utf-32-le"), "<u4"), at).tolist()
    assert [whole[i:j] for i, j in zip(starts, [*starts[1:], len(whole)], strict=True)] == [w for t in texts for w in bpe.WORDS.findall(t)]


def test_words_of_one_hash_are_told_apart(monkeypatch):
    monkeypatch.setattr(word_table, "word_keys", lambda cp, starts: np.full(len(starts), 12345, np.uint64))
    table = word_table.WordTable(lambda words: [[sum(map(ord, w)), len(w)] for w in words])
    for texts in (["one two", "three"], ["two", "", "one one two ab ba"]):
        ids, at = table.encode(texts)
        assert [ids[i:j].tolist() for i, j in zip(at[:-1], at[1:], strict=True)] == [[n for w in bpe.WORDS.findall(t) for n in (sum(map(ord, w)), len(w))] for t in texts]


def test_automaton_is_the_library(texts, library):
    c = bpe.codec(default_tokenizer())
    for t, ids in zip(texts, c.encode_all(texts), strict=True):
        want = library.encode(t, add_special_tokens=False).ids
        assert ids.tolist() == want, t
        assert c.decode(ids.astype("<u4").tobytes()).decode() == library.decode(want, skip_special_tokens=False)


def test_small_merges_by_brute_force():
    """All words of three letters up to nine long, against merging in order of rank."""
    rng = random.Random(7)
    for _ in range(15):
        tokens, merges = ["a", "b", "c"], []
        for _ in range(9):
            x, y = rng.choice(tokens), rng.choice(tokens)
            if x + y not in tokens:
                tokens.append(x + y)
                merges.append((x, y))
        a = bpe.MergeAutomaton({t: i for i, t in enumerate(tokens)}, merges)
        assert a.states <= len(merges) + 1
        for _ in range(300):
            w = "".join(rng.choice("abc") for _ in range(rng.randint(1, 9)))
            parts = list(w)
            for x, y in merges:
                i = 0
                while i < len(parts) - 1:
                    if (parts[i], parts[i + 1]) == (x, y):
                        parts[i : i + 2] = [x + y]
                    i += 1
            assert [tokens[i] for i in a.encode(w.encode())] == parts, (w, merges)


def test_word_memory_may_be_small():
    t = word_table.WordTable(lambda ws: [[len(w)] for w in ws], 40)
    rng = random.Random(1)
    for _ in range(30):
        texts = [" ".join("x" * rng.randint(1, 60) for _ in range(20)) for _ in range(5)]
        ids, at = t.encode(texts)
        assert ids.tolist() == [len(w) for x in texts for w in bpe.WORDS.findall(x)] and len(at) == 6


def test_digests(spark, library):
    docs = {r["doc_id"]: r["text"] for r in documents(spark, SMALL).collect()}
    for r in bpe.op2_bpe_automaton(spark, SMALL).collect():
        ids = library.encode(docs[r["doc_id"]], add_special_tokens=False).ids
        assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
        assert r["decoded_sha256"] == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_odd_rows(spark, odd, odd_rows, nothing):
    assert bpe.bpe_digest(odd).count() == len(odd_rows) and bpe.bpe_digest(nothing).count() == 0
    back = bpe.decoded(bpe.encoded(odd))
    assert sorted((str(r["doc_id"]), r["text"]) for r in back.collect()) == sorted((str(r[0]), r[1] or "") for r in odd_rows)
    assert all(r["whole"] for r in bpe.encoded_checked(odd).collect())


@pytest.mark.parametrize("n", [0, 1, 255, 256, 257, 5000])
@pytest.mark.parametrize("kind", ["small", "wide", "outliers", "same"])
def test_blocks_round_trip(n, kind):
    rng = np.random.default_rng(n + 1)
    x = {"small": rng.integers(0, 30, n), "wide": rng.integers(0, 1 << 32, n), "outliers": np.where(rng.random(n) < 0.05, rng.integers(0, 50_000, n), rng.integers(0, 40, n)), "same": np.full(n, 7)}[kind].astype(np.uint32)
    p = token_files.pack(x)
    assert (token_files.unpack(p) == x).all()
    assert all((token_files.unpack_block(p, k) == x[256 * k : 256 * k + 256]).all() for k in range(-(-n // 256)))
    for k in range(-(-n // 256)):
        assert (token_files.unpack_block(p, k) == x[k * 256 : k * 256 + 256]).all()
    if kind in ("small", "outliers") and n == 5000:
        assert len(p) < n * 2


def test_bad_payload():
    with pytest.raises(ValueError):
        token_files.unpack(b"nope" + bytes(20))


def files_truth(rows, library):
    start, out = 0, []
    for name, text in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or "")):
        ids = np.array(library.encode(text or "", add_special_tokens=False).ids + [2], "<u4")
        out.append((name, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    return out


def test_files_of_a_table(spark, library):
    want = files_truth([(r["doc_id"], r["text"]) for r in documents(spark, SMALL).collect()], library)
    assert sorted(tuple(r) for r in token_files.op10_token_files(spark, SMALL).collect()) == sorted(want)


def test_files_of_odd_rows(spark, odd, odd_rows, nothing, library, tmp_path):
    folder = f"file://{tmp_path}/tokens"
    token_files.write_files(odd, folder)
    back = spark.read.parquet(folder)
    want = files_truth([r[:2] for r in odd_rows], library)
    assert sorted((tuple(r) for r in token_files.file_digest(back).collect()), key=str) == sorted(want, key=str)
    ids = {str(r["doc_id"]): np.frombuffer(r["ids"], "<u4").tolist() for r in token_files.read_documents(back).collect()}
    assert ids["8"] == [*library.encode("x").ids, 2]
    assert token_files.token_segments(nothing).count() == 0
