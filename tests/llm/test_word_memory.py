"""The token store's memory of words: bounded, and words in use are not encoded anew when it is full."""

from narrowreal.llm import bpe, token_store
from narrowreal.llm.queries import tokenizer_text


def test_words_in_use_stay():
    text = tokenizer_text()
    encoder = token_store.LibraryEncoder(bpe.Vocabulary(text), text, keep=40)
    known, calls = encoder.known, []
    tokenize = known.tokenize
    known.tokenize = lambda word: calls.append(word) or tokenize(word)
    texts = [f"the house and {chr(97 + k % 26) * (2 + k // 26)} of" for k in range(300)]
    got = list(encoder.batch(texts))
    assert got == list(token_store.LibraryEncoder(bpe.Vocabulary(text), text).batch(texts))
    assert [calls.count(w) for w in ("the", "house", "and", "of")] == [1, 1, 1, 1]
    assert len(known) + len(known.older) <= 40
