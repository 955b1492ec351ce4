"""The encoder numbers words before it looks any up, and parts texts as Python does."""

import random

from pathsieve.llm import tokens


def test_only_distinct_words_are_looked_up(monkeypatch):
    asked, known = [], tokens.Encoder._known
    monkeypatch.setattr(tokens.Encoder, "_known", lambda self, words: asked.append(words) or known(self, words))
    rnd = random.Random(3)
    marks = [chr(i) for i in range(256)] + ["the", "word.", "<|", "İ", " ", "\U0001f600"] + [" "] * 60
    some = ["".join(rnd.choices(marks, k=rnd.randrange(60))).encode() for _ in range(500)] + [b"", b" ", b"\x0b\x0c", b" a", b"a ", b"a b " * 1000]
    e = tokens.Encoder(tokens.word_bpe())
    got = e.encode_many(some)
    assert all(len(set(w)) == len(w) for w in asked) and sum(map(len, asked)) <= len({w for t in some for w in t.split()})
    assert [x.tolist() for x in got] == [e.tokenizer.encode(t.decode(), add_special_tokens=False).ids + [1] for t in some]
