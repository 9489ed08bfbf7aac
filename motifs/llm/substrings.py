"""Substring dedup: recurring passages are confirmed by counts of windows, then located by sharded Aho-Corasick automata."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import ahocorasick
import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, by_size, mixed, salt_partitions, settle, words_of

#: Words of a window, words of the seed by which windows are found, characters of text in one shard.
WINDOW, SEED, SHARD = 35, 8, 2_000_000
#: Words of a block (every window of a passage holds a whole one), windows of the longest passage that travels in one piece.
BLOCK, PIECE = (WINDOW + 1) // 2, 64
#: Matches whose surroundings are compared at once.
AT_ONCE = 1 << 16


def _rolling(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of each run of n consecutive values."""
    size, factor = max(len(h) - n + 1, 0), 0x9E3779B97F4A7C15
    out, have, run, length = np.zeros(size, np.uint64), 0, h, 1
    while n and size:  # runs of 1, 2, 4 ... values, joined by the bits of n
        if n & 1:
            out = out * np.uint64(pow(factor, length, 1 << 64)) + run[have : have + size]
            have += length
        n >>= 1
        if n:
            run = run[: len(run) - length] * np.uint64(pow(factor, length, 1 << 64)) + run[length:]
            length *= 2
    return mixed(out)


class Windows:
    """Windows of a batch of texts laid end to end, with the seed (smallest run of SEED words) of each.

    The seed of a window depends on its words alone, so equal windows have equal seeds at the same offset.
    Consecutive windows with one seed form a span; a span's code stands for all its windows together.
    """

    def __init__(self, texts):
        self.words = [words_of(t) for t in texts]
        sizes = np.array([len(w) for w in self.words], np.int64)
        self.ends = np.cumsum(sizes)
        self.starts = self.ends - sizes
        # Each word is hashed where it stands: a table of the words seen costs more than hashing them again.
        h = np.concatenate([np.zeros(0, np.uint64), *(np.fromiter(map(xxhash.xxh64_intdigest, w), np.uint64, len(w)) for w in self.words)])
        self.word = h
        n = max(len(h) - WINDOW + 1, 0)
        left = np.repeat(self.ends, sizes)[:n] - np.arange(n)
        self.at = np.flatnonzero(left >= WINDOW)  # first words of windows that stay within a text
        seeds = _rolling(h, SEED)
        best, pos, have = seeds, np.arange(len(seeds)), 1
        for step in (1, 2, 4, 8, WINDOW - SEED + 1 - 16):
            m = max(len(best) - step, 0)
            keep = best[:m] <= best[step:]
            best, pos, have = np.where(keep, best[:m], best[step:]), np.where(keep, pos[:m], pos[step:]), have + step
        self.hash = _rolling(h, WINDOW)[self.at] if n else np.zeros(0, np.uint64)
        self.seed_at = pos[self.at] if n else np.zeros(0, np.int64)
        self.seed = best[self.at] if n else np.zeros(0, np.uint64)
        new = np.append(True, (self.seed_at[1:] != self.seed_at[:-1]) | (self.at[1:] != self.at[:-1] + 1)) if len(self.at) else np.zeros(0, bool)
        self.span_from = np.flatnonzero(new)
        self.span_to = np.append(self.span_from[1:], len(self.at))[: len(self.span_from)]
        a, b = self.span_from, self.span_to - 1
        off = (self.seed_at[a] - self.at[a]).astype(np.uint64)
        self.span_seed = self.seed[a]
        self.span_code = mixed(mixed(self.hash[a]) + self.hash[b] * np.uint64(3) + off * np.uint64(1009) + (b - a).astype(np.uint64))


def _tally(*arrays: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index of one row of each distinct combination, and how often it occurs."""
    order = np.lexsort(arrays)
    new = np.append(True, np.any([a[order][1:] != a[order][:-1] for a in arrays], axis=0)) if len(order) else np.zeros(0, bool)
    first = np.flatnonzero(new)
    return order[first], np.diff(np.append(first, len(order)))


def _signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)


def pieces(w: Windows, known: np.ndarray) -> Iterator[tuple[np.ndarray, int, int]]:
    """(codes, first word, end): the confirmed passages of a batch of texts, each code at its first place only.

    A passage is a run of confirmed windows that follow each other, so every window inside it is confirmed; long
    ones are cut so that each window lies whole in one piece.
    """
    spans = np.flatnonzero(np.isin(w.span_code, known))
    spans = spans[np.unique(w.span_code[spans], return_index=True)[1]]
    alone = np.flatnonzero(np.isin(w.hash, known))
    alone = alone[np.unique(w.hash[alone], return_index=True)[1]]
    n = w.span_to[spans] - w.span_from[spans]
    inside = np.repeat(w.span_from[spans] - np.cumsum(n) + n, n) + np.arange(n.sum())
    at = np.append(inside, alone)
    code = np.append(np.repeat(w.span_code[spans], n), w.hash[alone])
    order = np.lexsort((code, at))
    at, code = at[order], code[order]
    first = w.at[at]
    if len(at):
        run = np.cumsum(np.append(True, (np.diff(first) > 1) | (np.diff(np.searchsorted(w.ends, first, side="right")) > 0)))
        start = first[np.searchsorted(run, run)]
        piece = np.flatnonzero(np.append(True, (run[1:] != run[:-1]) | ((first - start)[1:] // PIECE != (first - start)[:-1] // PIECE)))
        for a, b in zip(piece.tolist(), np.append(piece[1:], len(at)).tolist(), strict=True):
            yield np.unique(code[a:b]), int(first[a]), int(first[b - 1]) + WINDOW


class Passages:
    """Confirmed passages as an Aho-Corasick automaton of their blocks; the symbols are words themselves, numbered.

    Every passage is cut into blocks of BLOCK words from its first word on. Any window of it holds a whole block, so
    each occurrence of a window in a text shows as a match of the automaton. From each match the agreement with the
    passage is followed to both sides word by word; where WINDOW words agree, the text holds confirmed windows.
    """

    def __init__(self, texts: list[bytes]):
        words = [t.split() for t in texts]
        self.number = {x: i for i, x in enumerate(dict.fromkeys(x for ws in words for x in ws), 1)}
        edge = np.zeros(WINDOW, np.int64)  # 0 stands for no word of a passage
        parts = [np.fromiter(map(self.number.__getitem__, ws), np.int64, len(ws)) for ws in words]
        self.line = np.concatenate([edge, *(x for p in parts for x in (p, edge))])
        at = WINDOW + np.cumsum([0, *(len(p) + WINDOW for p in parts)])
        places: dict[tuple, list[int]] = {}
        for a, p in zip(at.tolist(), parts, strict=False):
            ids = p.tolist()
            for j in range(0, len(ids) - BLOCK + 1, BLOCK):
                places.setdefault(tuple(ids[j : j + BLOCK]), []).append(a + j)
        #: the places of block k in the line are place[first[k]:first[k + 1]]
        self.first = np.cumsum([0, *map(len, places.values())])
        self.place = np.fromiter((x for xs in places.values() for x in xs), np.int64, int(self.first[-1]))
        self.automaton = ahocorasick.Automaton(ahocorasick.STORE_INTS, ahocorasick.KEY_SEQUENCE)
        for i, key in enumerate(places):
            self.automaton.add_word(key, i)
        if places:
            self.automaton.make_automaton()

    def marks(self, texts: list[list[bytes]]) -> list[np.ndarray]:
        """Per text (its words) whether each word lies in a window that the passages hold.

        The texts are laid end to end with a word that no passage has between them. Such a word ends every match,
        so what streams through the automaton are the stretches of words that passages have.
        """
        sizes = np.array([len(ws) for ws in texts], np.int64)
        starts = WINDOW + np.cumsum(sizes + 1) - sizes - 1
        line = np.full(int(sizes.sum()) + len(texts) + 2 * WINDOW, -1)
        for a, ws in zip(starts.tolist(), texts, strict=True):
            line[a : a + len(ws)] = np.fromiter(map(self.number.get, ws, repeat(-1)), np.int64, len(ws))
        marks = np.zeros(len(line) + 1, np.int64)
        if len(self.place):
            known = line > 0
            begins = np.flatnonzero(known[1:] & ~known[:-1]) + 1
            stops = np.flatnonzero(known[:-1] & ~known[1:]) + 1
            long = stops - begins >= WINDOW
            ends, blocks = [], []
            for a, b in zip(begins[long].tolist(), stops[long].tolist(), strict=True):
                for end, block in self.automaton.iter(tuple(line[a:b].tolist())):
                    ends.append(a + end)
                    blocks.append(block)
            for lo in range(0, len(ends), AT_ONCE):
                end, block = np.array(ends[lo : lo + AT_ONCE], np.int64), np.array(blocks[lo : lo + AT_ONCE], np.int64)
                many = self.first[block + 1] - self.first[block]
                d = np.repeat(end - BLOCK + 1, many)
                p = self.place[np.repeat(self.first[block] - np.cumsum(many) + many, many) + np.arange(len(d))]
                left, right = self._agree(line, d, p, -1), self._agree(line, d + BLOCK - 1, p + BLOCK - 1, 1)
                whole = left + BLOCK + right >= WINDOW
                np.add.at(marks, (d - left)[whole], 1)
                np.add.at(marks, (d + BLOCK + right)[whole], -1)
        on = np.cumsum(marks) > 0
        return [on[a : a + n] for a, n in zip(starts.tolist(), sizes.tolist(), strict=True)]

    def _agree(self, line: np.ndarray, d: np.ndarray, p: np.ndarray, way: int) -> np.ndarray:
        """How many words beyond (d, p) agree in text and passage, up to WINDOW - 1."""
        run, live = np.zeros(len(d), np.int64), np.arange(len(d))
        for t in range(1, WINDOW):
            live = live[line[d[live] + way * t] == self.line[p[live] + way * t]]
            if not len(live):
                break
            run[live] = t
        return run


def remove_repeats(docs: DataFrame, carry: list[str] | None = None, shard: int = SHARD, as_is: bool = False) -> DataFrame:
    """Drop every word that lies in a window of WINDOW words whose words also start anywhere else.

    docs: doc_id, text and others (`carry` names those handed through as struct `doc`; default all). Returns
    doc, doc_id, n_words, n_removed, kept (the words left, joined by one blank; with `as_is` the text itself
    where no word goes). Windows are judged on the input: of a repeated passage no copy stays.

    1. Seeds: every text's window seeds are counted over all documents; those met once are done with.
    2. Spans: around recurring seeds, spans of windows are counted whole; where one seed has different
       spans, the windows of those are counted one by one. What recurs is confirmed.
    3. Passages: each confirmed code has a home, the first shard of documents that has it; from there its words go,
       as part of a passage, to every shard of documents that has the code.
    4. Each shard compiles the passages sent to it into an Aho-Corasick automaton (`Passages`) and streams all its
       documents through it. The automaton alone decides, by words: codes only say which passages a shard needs.
    Documents are dealt to shards by row, once, so a hot passage or source spreads over all of them. Codes are 64-bit
    hashes: two different windows with one code, each met once, would be taken for one that recurs.

    Null or blank text: no words. Repeated rows repeat each other's windows. Empty table: no rows.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark)
    names = docs.columns if carry is None else carry
    chars = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    shards = max(salt_partitions(spark), int(chars // shard) + 1)
    here = docs.select("doc_id", "text", F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(shards)).cast("int").alias("s"), *([F.struct(*[F.col(f"`{c}`") for c in names]).alias("doc")] if names else []))
    base = scratch.keep_dealt(here, "s")

    def seeds(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for part in by_size(b, "text", shard):
                w = Windows(part["text"])
                docs_of = np.searchsorted(w.ends, w.at[w.span_from], side="right")
                s = part["s"].to_numpy()[docs_of] if len(docs_of) else np.zeros(0, np.int32)
                one, n = _tally(w.span_seed, s.astype(np.int64))
                yield pd.DataFrame({"g": _signed(w.span_seed[one]), "s": s[one], "n": n})
                del w, docs_of, s, one, n
            settle()

    found = scratch.keep(base.select("text", "s").mapInPandas(seeds, "g long, s int, n long"))
    often = scratch.keep(found.groupBy("g").agg(F.sum("n").alias("m")).where("m > 1").select("g"))
    wanted = scratch.keep(found.join(often, "g").select("s", "g").distinct())
    scratch.drop(found, often)
    text = base.select("s", "text")

    def spans(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        settle()
        w = Windows(left["text"])
        use = np.flatnonzero(np.isin(_signed(w.span_seed), right["g"].to_numpy()))
        one, n = _tally(w.span_code[use], w.span_seed[use])
        use = use[one]
        return pd.DataFrame({
            "s": np.full(len(use), key[0], np.int32), "g": _signed(w.span_seed[use]), "code": _signed(w.span_code[use]), "n": n,
            "w": pd.Series([_signed(w.hash[a:b]) for a, b in zip(w.span_from[use], w.span_to[use], strict=True)], dtype=object),
        })

    every = scratch.keep(text.groupBy("s").cogroup(wanted.groupBy("s")).applyInPandas(spans, "s int, g long, code long, n long, w array<long>"))
    kinds = scratch.keep(every.groupBy("g", "code").agg(F.sum("n").alias("n")))
    whole = scratch.keep(kinds.where("n > 1").select("code"))
    mixed_g = scratch.keep(kinds.groupBy("g").agg(F.count("*").alias("kinds"), F.min("n").alias("least")).where("kinds > 1 AND least = 1").select("g"))
    inner = scratch.keep(every.join(mixed_g, "g").select("s", "n", F.explode("w").alias("code")))
    twice = scratch.keep(inner.groupBy("code").agg(F.sum("n").alias("m")).where("m > 1").select("code"))
    known = scratch.keep(
        every.select("s", "code").join(whole, "code").select("s", "code")
        .unionAll(inner.select("s", "code").join(twice, "code").select("s", "code")).distinct()
    )
    scratch.drop(wanted, every, kinds, whole, mixed_g, inner, twice)
    homes = known.groupBy("code").agg(F.min("s").alias("s"))

    def passages(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        settle()
        w = Windows(left["text"])
        words = [x for ws in w.words for x in ws]
        rows = [(_signed(codes), b" ".join(words[a:b])) for codes, a, b in pieces(w, right["code"].to_numpy().astype(np.int64).view(np.uint64))]
        ids = (np.int64(key[0]) << 32) + np.arange(len(rows))
        return pd.DataFrame({"p": ids, "codes": pd.Series([r[0] for r in rows], dtype=object), "words": pd.Series([r[1] for r in rows], dtype=object)})

    held = scratch.keep(text.groupBy("s").cogroup(homes.groupBy("s")).applyInPandas(passages, "p long, codes array<long>, words binary"))
    needs = known.join(held.select("p", F.explode("codes").alias("code")), "code").select("s", "p").distinct()
    sent = needs.join(held.select("p", "words"), "p").select("s", "words")

    extra = [f"doc {base.schema['doc'].dataType.simpleString()}"] if names else []

    def locate(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        settle()
        texts = [words_of(t) for t in left["text"]]
        out = []
        for ws, off, text in zip(texts, Passages(right["words"].tolist()).marks(texts), left["text"], strict=True):
            if as_is and not off.any():
                out.append((len(ws), 0, text))
                continue
            kept = ws if not off.any() else [x for x, o in zip(ws, off.tolist(), strict=True) if not o]
            out.append((len(ws), int(off.sum()), b" ".join(kept).decode("utf-8", "surrogatepass")))
        res = pd.DataFrame(out, columns=["n_words", "n_removed", "kept"])
        res["doc_id"] = pd.array(left["doc_id"], dtype="Int64")
        if names:
            res["doc"] = left["doc"].to_numpy()
        return res[["doc_id", "n_words", "n_removed", "kept", *(["doc"] if names else [])]]

    return base.groupBy("s").cogroup(sent.groupBy("s")).applyInPandas(locate, ", ".join(["doc_id long", "n_words long", "n_removed long", "kept string", *extra]))


def without_repeats(docs: DataFrame, **options) -> DataFrame:
    """The documents with their repeated words gone; texts that lose nothing stay as they are, n_chars follows the text."""
    out = remove_repeats(docs, carry=[c for c in docs.columns if c != "text"], as_is=True, **options)
    new = {"text": F.col("kept")}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(F.col("n_removed") > 0, F.length("kept").cast("long")).otherwise(F.col("doc.n_chars"))
    return out.select(*[(new[c] if c in new else F.col(f"doc.`{c}`")).alias(c) for c in docs.columns])
