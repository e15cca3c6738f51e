"""The token store cuts texts at white space first: the same ids as the library, fewer lookups, and words in several pieces are not encoded anew."""

import numpy as np
from tokenizers import Tokenizer

from narrowreal.llm import bpe, token_store
from narrowreal.llm.queries import tokenizer_text


def test_same_ids_as_the_library_and_one_lookup_a_piece():
    text = tokenizer_text()
    library, vocab = Tokenizer.from_str(text), bpe.Vocabulary(text)
    encoder = token_store.LibraryEncoder(vocab, text, keep=60)
    texts = ["The house, isn't 42nd; 'tis", "a\x1cb \x1f c\x85d\xa0e f　g", "Straße, l'été ÀÇ! ΟΔΟΣ, Σ. Ᲊx ᲀ,", "<|endoftext|>the,house <|startoftext|>", "", "日本語。漢字, x" * 9, "퟿\x00, \x7f- ª²½ ǅ"]
    for a in [*range(0x250), *range(0x2000, 0x2070), 0x1680, 0x3000, 0x0558, 0x10FFFF]:
        texts.append(f"ab{chr(a)}c, {chr(a)} d{chr(a)}.")
    assert [np.frombuffer(x, "<u4").tolist() for x in encoder.batch(texts)] == [library.encode(t, add_special_tokens=False).ids for t in texts]
    assert len(encoder.known) + len(encoder.known.older) <= 60
    assert encoder.split.tokens("The house, isn't") == ["the", "house,", "isn't"]


def test_pieces_of_known_words_are_kept_and_of_new_words_not():
    text = tokenizer_text()
    encoder = token_store.LibraryEncoder(bpe.Vocabulary(text), text)
    list(encoder.batch(["qwxyzzy, qwxyzzy"]))
    assert "qwxyzzy," not in encoder.known and "qwxyzzy" in encoder.known
    list(encoder.batch(["qwxyzzy, " + "qwxyzzy," * 9]))
    assert "qwxyzzy," in encoder.known and "qwxyzzy," * 9 not in encoder.known and encoder.known.encoded == 2
