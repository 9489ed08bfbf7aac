"""Token ids word by word against the tokenizer on whole texts."""

import random

import numpy as np
import pyarrow as pa
import pytest

from motifs.llm import packing, queries, wordpieces

LETTERS = [
    *"abcdeABCÄÖÜäöüßéÿ×÷Þ" * 3, *[" "] * 8, *"0123456789.,!#$%&*()@|\\''_-~`^", "İ", "K", "ı", "ſ", "Σ", "ς", "J", "̌", "́", "I", "̇", "\x85", "\xa0",
    " ", "　", "\x1c", "\x1f", "\x0b", "\x0c", "'s", "'T", "'ll", "<|endoftext|>", "<|", "|>", "é", "가", "ᄀ", "ᅡ", "日", "🙂", "‍", "ﬁ", "ǅ", "٣", "²", "\n", "\t", "\x00", "﻿",
]


@pytest.fixture(scope="module")
def path():
    return queries.tokenizer_path()


def test_ids_of_any_text_are_the_tokenizers(path):
    from tokenizers import Tokenizer

    rng, whole = random.Random(5), Tokenizer.from_file(path)
    texts = ["İ.", "KİTAPLİ.", "ABİ, x", "", " ", None, "x" * 300, "<|startoftext|>A"] + ["".join(rng.choices(LETTERS, k=rng.randint(0, 40))) for _ in range(20_000)]
    ids, ends = wordpieces.WordIds(path).encode(pa.array(texts), 2)
    for text, a, b in zip(texts, np.append(0, ends[:-1]).tolist(), ends.tolist(), strict=True):
        assert ids[a:b].tolist() == [*whole.encode(text or "", add_special_tokens=False).ids, 2], text


def test_ids_of_a_sliced_array_and_of_none(path):
    words = wordpieces.WordIds(path)
    some = pa.array(["one two", "three, four", None, "fünf"])
    every, ends = words.encode(some, 2)
    part, _ = words.encode(some.slice(1, 2), 2)
    assert part.tolist() == every[ends[0] : ends[2]].tolist()
    assert [len(x) for x in words.encode(some.slice(0, 0), 2)] == [0, 0]
    assert words.encode(some.cast(pa.large_string()), 2)[0].tolist() == every.tolist()


def test_knapsack_against_brute_force():
    rng = np.random.default_rng(8)
    for _ in range(30):
        sizes = np.unique(rng.integers(1, 25, 6))
        worth, room = rng.random(len(sizes)), 60
        best = np.zeros(room + 1)
        for c in range(1, room + 1):
            best[c] = max([best[c - 1]] + [best[c - s] + v for s, v in zip(sizes, worth, strict=True) if s <= c])
        patterns = packing.best_patterns(sizes, worth, room)
        assert (patterns[0] * worth).sum() == pytest.approx(best[room])
        assert all((p * sizes).sum() <= room for p in patterns)
