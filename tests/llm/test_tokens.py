"""The fast way to ids gives those of the given tokenizer file."""

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from disclosure.llm import pack

IDS = pack.ByteTokenizer()


def exact(text):
    return IDS._exact.encode(text, add_special_tokens=False).ids


@settings(max_examples=400, deadline=None)
@given(st.text(max_size=60))
def test_any_text(text):
    assert IDS(text) == exact(text)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from([" ", "  ", "\n", "\r\n", "\t", " ", " ", "\x00", "\x85", "‍", "́", "'s", "'LL", "don't", "a", "É", "中", "१", "½", "٣", "😀", "👩‍💻", "﻿", "\U0010ffff", "<|endoftext|>", "<|end", "1234", "__", "..."]), max_size=30))
def test_awkward_pieces(parts):
    assert IDS("".join(parts)) == exact("".join(parts))


@pytest.mark.parametrize("first", range(7))
def test_code_points(first):
    """Each code point beside letters, digits, spaces and marks; every 149th of them, from seven starts (all were compared once)."""
    for c in range(first * 21, 0x110000, 149):
        if not 0xD800 <= c < 0xE000:
            text = f"x{chr(c)}y {chr(c)}{chr(c)} 1{chr(c)}2 ,{chr(c)}, '{chr(c)}"
            assert IDS(text) == exact(text), hex(c)


def test_whole_table(spark, medium):
    for (text,) in spark.read.parquet(f"{medium}/documents.parquet").select("text").collect():
        assert IDS(text or "") == exact(text or "")
