import numpy as np
from tilejoin import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from tilejoin.llm.tokens import WordTokenizer

PATH = _tokenizer_assets.path("word_bpe_49k.json")
WHOLE = Tokenizer.from_file(PATH)
PIECES = st.sampled_from(["the", "Don't", "x's,", "'ll", "A", "J̌", "é", "́", "É", "İ", "Σας", "ΣΑΣ", "12", "3.14", "a1b", "!!", "***", ".,;", "…", "»", "ß", "日本語", " ", " ", "\x1c", "\x85",
    " ", "  ", "\n", "\t", "\r\n", "\x0b", ".", ",", "<|endoftext|>", "<|EndOfText|>", "<|", "|>", "🙂", "٣", "ǅ", "'S", "they'RE", "Å", "﻿", "#1", "a,b.", "wh.&&&"])


@settings(max_examples=400, deadline=None)
@given(st.lists(st.one_of(PIECES, st.text(max_size=4)), max_size=12), st.integers(1, 5))
def test_ids_are_the_librarys_on_whole_texts(parts, remembered):
    text = "".join(parts)
    try:
        data = text.encode()
    except UnicodeEncodeError:
        return
    want = WHOLE.encode(text, add_special_tokens=False).ids
    for mine in (WordTokenizer.of(PATH), WordTokenizer.of(PATH)):
        mine.remembered = remembered
        assert np.frombuffer(mine.encode(data), "<u4").tolist() == want


def test_words_of_latin_letters_go_to_the_model_alone():
    letters = [chr(c) for c in range(0xC0, 0x250) if chr(c).isalpha() and c != 0x130]
    words = [w for c in letters for w in (c, f"a{c}b", f"É{c}", f"{c}.", f"x{c}!?")]
    mine = WordTokenizer(PATH)
    whole, asked = mine.whole, []

    class Asked:
        def encode(self, text, **options):
            asked.append(text)
            return whole.encode(text, **options)

    mine.whole = Asked()
    for w in words:
        assert np.frombuffer(mine.encode(w.encode()), "<u4").tolist() == WHOLE.encode(w, add_special_tokens=False).ids
    assert set(asked) <= {".", "!?"}  # signs alone


@pytest.mark.parametrize("text", [None, b""])
def test_nothing_has_no_ids(text):
    assert WordTokenizer.of(PATH).encode(text) == b""
