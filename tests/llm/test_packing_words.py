"""Ids of the fast library are those of the vocabulary file, also of texts that go to the library whole."""

import pytest

from keyset.llm import packing
from keyset.llm.queries import PLAIN, RANKS, public

TEXTS = ["", "plain text's  here\n\n x", "日本語 é", *(f"a{x}b {x} c" for x in packing.ODD), "a long one's 12 words. " * 60_000]


@pytest.fixture(scope="module")
def words():
    return packing.Words(PLAIN, public.PATTERN, RANKS)


@pytest.mark.parametrize("text", TEXTS, ids=range(len(TEXTS)))
def test_ids(words, text):
    assert next(words.ids([text])).tolist() == words.lib.encode(text, add_special_tokens=False).ids


def test_characters_that_need_the_library_are_found_one_by_one():
    assert all(isinstance(x, str) for x in packing.ODD) and len(packing.ODD) == 8
