"""Token ids of many words at once, for tokenizers that merge letters inside a word."""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of words merged together (over one, up to the next), words in one such block, words whose ids are remembered.
WIDTHS, BLOCK, REMEMBERED = (0, 4, 6, 8, 11, 16, 24, 40), 1 << 15, 100_000
#: Rank that stands for no merge, and place that holds no letter.
NONE, BLANK = np.int32(2**31 - 1), 512
#: Kinds of bytes in words merged here: 1 letters, 2 marks (no apostrophe, which may begin a suffix, and no bar, which special tokens have), 3 digits; 0 no part of such a word.
KINDS = np.array([1 if chr(b).isalpha() or b == 0xC3 else 3 if chr(b).isdigit() else 2 if 32 < b < 127 and chr(b) not in "'|" else 0 for b in range(128)] + [1 if b == 0xC3 else 0 for b in range(128, 256)], np.uint8)


def _byte_letters() -> list[str]:
    """The letter that byte-level tokenizers put for each byte: itself if printable, else the next free one from 256."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    free = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(free)) for b in range(256)]


class Merges:
    """Ranks of pairs of token ids, looked up for whole columns: a table with linear probing."""

    def __init__(self, vocabulary: dict[str, int], merges: list, suffix: str):
        pairs = [m if isinstance(m, list) else m.split(" ") for m in merges]
        self.width = len(vocabulary) + 1
        key = np.array([vocabulary[a] * self.width + vocabulary[b] for a, b in pairs], np.int64)
        self.joined = np.array([vocabulary[a + b] for a, b in pairs], np.int32)
        self.size = 1 << (4 * max(len(key), 4)).bit_length()
        self.keys, self.ranks = np.full(self.size, -1, np.int64), np.full(self.size, NONE, np.int32)
        left, at = np.arange(len(key)), self._slot(key)
        while len(left):
            free = np.flatnonzero(self.keys[at] < 0)
            _, first = np.unique(at[free], return_index=True)
            put = free[first]
            self.keys[at[put]], self.ranks[at[put]] = key[left[put]], left[put]
            rest = np.ones(len(left), bool)
            rest[put] = False
            left, at = left[rest], (at[rest] + 1) % self.size
        letters = _byte_letters()
        #: ids of letters inside a word and at its end, and one that joins with nothing
        self.letters = np.array([vocabulary[x] for x in letters] + [vocabulary[x + suffix] for x in letters] + [self.width - 1], np.int32)
        self.first = np.array([self.rank(np.full(len(self.letters), x, np.int32), self.letters) for x in self.letters])

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(65 - self.size.bit_length())).astype(np.int64)

    def rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a.astype(np.int64) * self.width + b
        at = self._slot(key)
        held = self.keys[at]
        out = np.where(held == key, self.ranks[at], NONE)
        todo = np.flatnonzero((held != key) & (held >= 0))
        while len(todo):
            at[todo] = (at[todo] + 1) % self.size
            held = self.keys[at[todo]]
            hit = held == key[todo]
            out[todo[hit]] = self.ranks[at[todo[hit]]]
            todo = todo[~hit & (held >= 0)]
        return out

    def merge(self, letter: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids, which places are left) for words, one a row of places in `letters`, with at least one blank place at either end.

        In every round each word joins the first of its pairs of least rank. Places are chained, so that a round
        touches only the pair that joins and its neighbours.
        """
        n, w = letter.shape
        ids, rank, left = self.letters[letter], np.full((n, w), NONE), letter != BLANK
        rank[:, :-1] = self.first[letter[:, :-1], letter[:, 1:]]
        after = np.broadcast_to(np.arange(1, w + 1, dtype=np.int32), (n, w)).copy()
        before = after - 2
        ids_, rank_, left_, after_, before_ = (x.reshape(-1) for x in (ids, rank, left, after, before))
        row = np.arange(n)
        while len(row):
            at = (rank[row] if len(row) < n else rank).argmin(1)
            place = row * w + at
            best = rank_[place]
            live = best != NONE
            if not live.all():
                row, place, best = row[live], place[live], best[live]
            start = row * w
            gone, prev = start + after_[place], start + before_[place]
            end = after_[gone]
            new = self.joined[best]
            ids_[place], left_[gone], rank_[gone], after_[place] = new, False, NONE, end
            end = start + end
            before_[end] = place - start
            rank_[place], rank_[prev] = self.rank(new, ids_[end]), self.rank(ids_[prev], new)
        return ids, left


class WordIds:
    """Token ids of texts, word by word: the tokenizer drops white space and nothing in it reaches across a blank.

    Words of ASCII and the letters of U+00C0 to U+00FF are merged here: neither composing nor lower-casing does more to
    them than fold case, and they fall into runs of letters, runs of marks and single digits, between which nothing
    merges. All other words go whole through the tokenizer; REMEMBERED of those are kept at a time, so memory is bounded.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        self.tokenizer, self.known = Tokenizer.from_file(path), {}
        self.merges = Merges(model["vocab"], model["merges"], model["end_of_word_suffix"])

    def _whole(self, words: list[str]) -> list[np.ndarray]:
        out = []
        for w in words:
            if w not in self.known:
                if len(self.known) >= REMEMBERED:
                    self.known.clear()
                self.known[w] = np.array(self.tokenizer.encode(w, add_special_tokens=False).ids, np.int32)
            out.append(self.known[w])
        return out

    def of_words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids, first, count): the ids of word i are those from first[i] on."""
        at = np.frombuffer(words.buffers()[1], np.int32)[words.offset : words.offset + len(words) + 1].astype(np.int64)
        raw = np.frombuffer(words.buffers()[2], np.uint8) if words.buffers()[2] else np.zeros(0, np.uint8)
        size = np.diff(at)
        raw = np.append(raw[: at[-1]], np.uint8(0))
        before = np.append(np.uint8(0), raw[:-1])
        high = (before == 0xC3) & (raw >= 0x80) & (raw != 0x97) & (raw != 0xB7)
        kind = np.where(high, np.uint8(1), KINDS[raw])
        last = np.append(kind[1:] != kind[:-1], True) | (kind == 3)
        last[at[1:] - 1] = True
        low = raw + 32 * (((raw >= 65) & (raw <= 90)) | (high & (raw < 0x9F))).astype(np.int64) + 256 * last
        odd = np.append(0, np.cumsum(kind == 0))
        column = (size > 0) & (size <= WIDTHS[-1]) & (odd[at[1:]] == odd[at[:-1]])
        first, count, parts, used = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64), [], 0
        for short, long in zip(WIDTHS, WIDTHS[1:], strict=False):
            some = np.flatnonzero(column & (size > short) & (size <= long))
            for mine in np.split(some, range(BLOCK, len(some), BLOCK)):
                grid = np.arange(long)[None]
                letter = np.full((len(mine), long + 2), BLANK)
                body = low[np.minimum(at[mine][:, None] + grid, len(low) - 1)]
                letter[:, 1:-1] = np.where(grid < size[mine][:, None], body, BLANK)
                ids, left = self.merges.merge(letter)
                count[mine] = left.sum(1)
                first[mine] = used + np.cumsum(count[mine]) - count[mine]
                parts.append(ids[left])
                used += len(parts[-1])
        rest = np.flatnonzero(~column & (size > 0))
        whole = self._whole(words.take(pa.array(rest)).to_pylist())
        count[rest] = np.fromiter(map(len, whole), np.int64, len(whole))
        first[rest] = used + np.cumsum(count[rest]) - count[rest]
        return np.concatenate([*parts, *whole, np.zeros(0, np.int32)]), first, count

    def encode(self, texts: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after the other, each ended by `end`; where each text ends). A null text has no words."""
        split = pc.ascii_split_whitespace(texts.cast(pa.string()).fill_null(""))
        coded = split.flatten().dictionary_encode()
        ids, first, count = self.of_words(coded.dictionary)
        place = coded.indices.to_numpy()
        n = count[place]
        upto = np.append(0, np.cumsum(n))
        words = np.asarray(split.offsets, np.int64) - split.offsets[0].as_py()
        ends = upto[words[1:]] + np.arange(1, len(texts) + 1)
        out = np.full(int(upto[-1]) + len(texts), end, np.uint32)
        body = np.ones(len(out), bool)
        body[ends - 1] = False
        out[body] = ids[np.repeat(first[place] - upto[:-1], n) + np.arange(upto[-1])]
        return out, ends
