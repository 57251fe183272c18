"""Ids by columns against the library, and how often a word is encoded."""

from __future__ import annotations

import pyarrow as pa
import pytest

from label_resolver.llm import bpe
from label_resolver.llm.queries import tokenizer_path

TEXTS = ["", None, " \t ", "One two, two!  ONE\u00a0two\u2028three\u3000end\n", "a\x1cb \x1f c", "naïve Ünïts 東京 ½ 12345 x_y", "e\u0301 \u0130stanbul ſ", "word " * 50, "é" * 300, "\0 nul \x85 next", "don't we'll  "]


@pytest.mark.parametrize("limit", [2, 1000])
def test_ids_are_the_library_s(limit):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokenizer_path())
    table = bpe.IdTable(bpe.loaded(tokenizer_path()))
    table.chunks.limit = table.words.limit = limit
    special = next(iter(table.bpe.specials))
    texts = [*TEXTS, f"a{special} b{special}{special}", special]
    want = [library.encode(t or "", add_special_tokens=False).ids for t in texts]
    for some in (slice(0, 6), slice(3, None), slice(0, None)):
        ids, size = table.ids(pa.array(texts[some]))
        assert ids.tolist() == [i for x in want[some] for i in x] and size.tolist() == [len(x) for x in want[some]]


def test_words_beside_other_signs_are_encoded_once(monkeypatch):
    table, seen = bpe.IdTable(bpe.loaded(tokenizer_path())), []
    made = table.words.make
    table.words.make = lambda words: (seen.extend(words), made(words))[1]
    table.ids(pa.array(["blick blick, blick. (blick)", "blick!"]))
    table.ids(pa.array(["blick? blick"]))
    assert seen.count("blick") == 1
