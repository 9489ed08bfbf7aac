"""Hashes of the words behind windows."""

import xxhash

from motifs.llm.substrings import Windows


def test_words_are_hashed_where_they_stand():
    texts = [" ".join(f"w{i % 50}" for i in range(90)), None, "", "é \ud800 x"]
    w = Windows(texts)
    assert w.word.tolist() == [xxhash.xxh64_intdigest(x) for ws in w.words for x in ws] and len(w.at) == 90 - 34
    assert len(Windows([]).word) == len(Windows([]).at) == 0
