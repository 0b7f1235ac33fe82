"""Words of many texts are run through the automaton together, with the library's results."""

from __future__ import annotations

import random

from quillgrid import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from quillgrid.llm import bpe

PATH = _tokenizer_assets.path("byte_bpe_50k.json")


@pytest.fixture(scope="module")
def coder():
    return bpe.ByteBpe(PATH)


def test_new_words_are_run_together_and_equal_the_library(coder, monkeypatch):
    """op2: each new word was run in a loop over its bytes, which took most of the time."""
    alone, own = [], bpe.MergeAutomaton.encode
    monkeypatch.setattr(bpe.MergeAutomaton, "encode", lambda self, w: (alone.append(w), own(self, w))[1])
    r = random.Random(5)
    word = lambda letters, n: "".join(r.choice(letters) for _ in range(r.randint(1, n)))
    texts = [" ".join(word("aeiounrstlé中", 20) + r.choice(["", ".", ",", "'s", "!?", "\n\nx", "7"]) for _ in range(50)) for _ in range(60)]
    texts += [word(" \n\t\r'sdtlm09AZ.é中　 \x1c\x1f\x85", 40) for _ in range(600)]
    texts += [None, "", "<|endoftext|>a <|endoftext|> b", "q" * 500 + " z" * 3, "中文" * 100 + " ok", "a" * 64 + " " + "a" * 63 + " " + "a" * 65]
    library = Tokenizer.from_file(PATH)
    library.no_truncation()
    library.no_padding()
    assert [i.tolist() for i in coder.encode_all(texts)] == [library.encode(t or "", add_special_tokens=False).ids for t in texts]
    assert all(len(w) > bpe.LONG for w in alone)
    assert [i.tolist() for i in map(coder.encode, texts[:70])] == [i.tolist() for i in coder.encode_all(texts[:70])]


def test_a_full_memory_changes_no_ids():
    small, texts = bpe.ByteBpe(PATH, memory=10), [f"alpha beta{i}. gamma delta\n{i * i}" for i in range(40)]
    want = [i.tolist() for i in bpe.ByteBpe(PATH).encode_all(texts)]
    assert [small.encode(t).tolist() for t in texts] == want and [i.tolist() for i in small.encode_all(texts)] == want
    assert len(small.chunks) < 200


def test_few_merges_run_together_as_alone():
    """A vocabulary of three letters, where merges take places from each other."""
    ids = {b"a": 0, b"b": 1, b"c": 2, b"ab": 3, b"bc": 4, b"abc": 5, b"aa": 6, b"bcb": 7}
    automaton = bpe.MergeAutomaton({i: t for t, i in ids.items()}, [(1, 2, 4), (0, 1, 3), (3, 2, 5), (0, 0, 6), (4, 1, 7)])
    r = random.Random(3)
    words = [bytes(r.choices(b"abc", k=r.randint(0, 30))) for _ in range(500)]
    assert automaton.encode_many(words) == [bpe._packed(automaton.encode(w)) for w in words]
