"""The pair index takes a bounded stretch of text at a time, and no text is made or held before its turn."""

from narrowreal.llm import bpe
from narrowreal.llm.queries import tokenizer_text


def test_texts_come_in_their_turn():
    vocab, read = bpe.Vocabulary(tokenizer_text()), []

    def texts():
        for k in range(40):
            read.append(k)
            yield f"word{k} and {chr(97 + k % 26) * 3} " * 20_000 if k % 4 else [None, ""][k % 8 // 4]

    most, got = 0, []
    for ids in bpe.Encoder(vocab).batch(texts()):
        got.append(ids)
        most = max(most, len(read) - len(got))
    assert len(got) == 40 and got[0] == got[4] == b"" and most <= 6  # 1,000,000 characters; before, all 40
    assert got == list(bpe.Encoder(vocab).batch(list(texts()), chars=1))
