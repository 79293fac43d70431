import random

import numpy as np
import pyarrow.parquet as pq
import pytest

from scorejoin.llm import merges, tokens

ODD = [None, "", " \n\t ", "one", "word " * 5000, "x" * 50_000, "é😀 ß\nñ"]
ODD += ["a  b", "a\n\nb", "a\t\n\tb", "don't\nI'll x's'tre 's", " a", "a ", "\n", "a\r\nb", "a\n b", " ", "   ", "\t\t x", "a\x1c  \x1c b", "a\x00b \x00"]
ODD += ["x y", "a   b", "a  　b", "x\u0085 y", "w" * 40 + "\n" + "v" * 16, "😀 中文", "ж" * 7 + " " + "ж" * 8]
ODD += ["<|endoftext|> x", "y <|endoftext|>z", "<|endof", "text|>"]


def library(texts):
    """The ids the library gives by default, and the end id."""
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(tokens.vocabulary_path())
    return [[*e.ids, 0] for e in model.encode_batch([t or "" for t in texts], add_special_tokens=False)]


def check(texts, encode):
    for text, got, want in zip(texts, encode(texts), library(texts)):
        assert got.tolist() == want, text


@pytest.mark.parametrize("memory", [500_000, 3])
def test_ids_equal_the_library(memory):
    texts = pq.read_table("/root/testdata/sf0.001/documents.parquet", columns=["text"]).column("text").to_pylist()
    check(texts + ODD, tokens.Encoder(memory=memory))


def test_random_texts():
    draw = random.Random(5)
    signs = list(" \n\tabtsrevlmd'''12éßα½.-!Z") + ["  ", "the", "'s", "'re", " ", "😀", "<|endoftext|>"]
    texts = ["".join(draw.choices(signs, weights=[3] * (len(signs) - 3) + [0.1, 0.5, 0.1], k=draw.randint(0, 50))) for _ in range(5000)]
    check(texts, tokens.Encoder())


def test_a_very_long_text_is_encoded_in_parts(monkeypatch):
    draw = random.Random(6)
    text = "".join(draw.choices(["ab", "c's", " ", " ", "  ", "\n", "\t ", "é"], k=20_000))
    monkeypatch.setattr(tokens.tk, "STEP_BYTES", 500)
    check([text, "x", None], tokens.Encoder())
    check(["a" * 3000, text[:2000]], tokens.Encoder())


def test_classes_of_two_byte_characters():
    chars = [chr(c) for c in range(0x80, 0x800) if not chr(c).isspace()]
    check([x + c + y for c in chars for x in ("", " ", "1") for y in ("b", "2", "'s")], tokens.Encoder())


def test_merges_leave_what_they_cannot_do_to_the_library():
    words = [b"abc", "中".encode(), b" x\xff", b"\xc3", "é".encode(), b" don't"]
    ends = np.cumsum([len(w) for w in words])
    able, count, ids = merges.Merges(tokens.vocabulary_path()).encode(np.frombuffer(b"".join(words), np.uint8), ends - [len(w) for w in words], ends)
    assert able.tolist() == [True, False, False, False, True, True] and (count > 0).tolist() == able.tolist() and count.sum() == len(ids)
