"""Words go to the byte-level library many at a time, with the ids that each has alone."""

import random

from quadlets.llm import tokens

WORDS = ["the", "don't", "'s", "it's", "x_1", "12345", "a1b2", "...", "--", "é", "naïve", "ПРИВЕТ", "привет", "日本語", "😀", "á", "́", "http://a.b/c?d=e", "<b>", "​", "�", "'", "''ll", "'ll", "#$%^", "١٢٣", "\x00", "\x7f"]


def test_same_ids_as_alone():
    byte_level = tokens.byte_level(tokens.vocabulary("byte_bpe_50k.json"))
    rng = random.Random(5)
    words = WORDS + ["".join(rng.choice("abcdxyz'0159.-_éжß中") for _ in range(rng.randrange(1, 14))) for _ in range(3000)]
    rng.shuffle(words)
    odd = ["", "a b", " ", "<|endoftext|>", *byte_level.special]
    alone = [byte_level.ids(" " + w) for w in words]
    assert byte_level.words(words) == alone
    for o in odd:
        assert byte_level.words([*words[:50], o, *words[50:99]]) == [*alone[:50], byte_level.ids(" " + o), *alone[50:99]]


def test_few_calls():
    byte_level = tokens.ByteLevel(tokens.vocabulary("byte_bpe_50k.json"))
    calls = []

    class Counted:
        def encode_ordinary(self, text, fast=byte_level.fast):
            calls.append(text)
            return fast.encode_ordinary(text)

    byte_level.fast = Counted()
    assert len(byte_level.words([f"word{i}" for i in range(4000)])) == 4000 and len(calls) <= 20
