"""Each operator against brute force, a round trip or held-out accuracy, and on odd inputs."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from motifs.llm import chat, common, hashsearch, langid, mixing, neighbours, packing, quality, queries, simhash, substrings, toxicity

SF = "/root/testdata/sf0.001"
WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LONG = " ".join(f"w{i % 977}" for i in range(60_000))
DOCS = "doc_id long, text string, lang string, source string, n_chars long, size int, row int, f int, g string, s int"


def odd_rows():
    """Nulls in every column, empty and very long texts, repeated rows and ids, clashing extra columns."""
    rows = [(1, None, "en", "a"), (2, "", "en", "a"), (3, " \t\n ", None, None), (4, LONG, "en", "b"), (5, "one", None, "b"), (5, "one", None, "b"), (None, "no id here", "en", None), (7, "123 !!", None, "c")]
    rows += [(10 + i, f"alpha beta gamma number{i} delta epsilon zeta", "en", "a") for i in range(6)] + [(None, None, None, None)]
    return [(*r, None if r[1] is None else len(r[1]), 1, 2, 3, "x", None) for r in rows]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(odd_rows(), DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.read.parquet(f"{SF}/labels.parquet")


def components_of(n, pairs):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_components(spark):
    rng = np.random.default_rng(1)
    pairs = [(int(a), int(b)) for a, b in rng.integers(0, 80, (60, 2))] + [(100 + i, 101 + i) for i in range(40)] + [(200, 201 + i) for i in range(50)]
    got = dict(map(tuple, common.components(common.Scratch(spark), spark.createDataFrame(pairs, "a long, b long")).collect()))
    want = components_of(300, pairs)
    used = {x for p in pairs if p[0] != p[1] for x in p}
    assert got == {x: want[x] for x in used}


def test_language_is_right_on_unseen_documents(spark):
    got = queries.op1_language_families(spark, SF)
    right = got.join(spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out")
    assert right.where("lang = lang_pred").count() >= 0.95 * right.count()


def test_language_on_odd_rows(odd, none, docs):
    model = langid.fit(docs)
    got = {r["doc_id"]: r for r in langid.identify(odd, model).collect()}
    assert langid.identify(odd, model).count() == odd.count()
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (1, 2, 3, 7))
    assert langid.identify(none, model).count() == 0
    assert langid.identify(odd, langid.fit(none)).where("lang_pred <> 'und'").count() == 0


def test_families_hold_close_languages():
    c = np.array([[1, 0.9, 0], [0.9, 1, 0], [0, 0, 1], [0, 0.1, 1]], float)
    assert langid.families(c / np.linalg.norm(c, axis=1, keepdims=True)) == [0, 0, 1, 1]


def filled(sizes, weights=(5, 2, 1), most=3):
    """Targets by sharing again and again until none is above its limit."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    target, fixed = {}, set()
    while True:
        rest = sum(sizes.values()) - sum(target[s] for s in fixed)
        total = sum(w[s] for s in names if s not in fixed)
        target |= {s: rest * w[s] / total for s in names if s not in fixed} if total else {}
        over = {s for s in names if s not in fixed and target[s] > most * sizes[s]}
        if not over:
            return target
        target |= {s: most * sizes[s] for s in over}
        fixed |= over


def test_mix_targets_and_takes(spark, docs):
    got = mixing.mix(docs, carry=["source"]).select("doc.source", "doc_id", "size", "source_size", "target", "taken").collect()
    sizes = Counter()
    for r in docs.collect():
        sizes[r["source"]] += len(WORDS.findall(r["text"] or ""))
    want, taken = filled(sizes), Counter()
    for r in got:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(want[r["source"]]) and r["taken"] <= 3 * r["size"]
        taken[r["source"]] += r["taken"]
    assert sum(abs(taken[s] - want[s]) for s in want) <= 0.05 * sum(want.values())
    again = mixing.mix(docs, carry=["source"]).select("doc.source", "doc_id", "size", "source_size", "target", "taken").collect()
    assert sorted(map(str, got)) == sorted(map(str, again))


def test_mix_with_one_large_source(spark):
    rows = spark.range(30_000).selectExpr("id AS doc_id", "repeat('w ', cast(id % 50 + 1 as int)) AS text", "if(id % 3 = 0, 'hot', concat('s', id % 7)) AS source")
    got = mixing.mix(rows, carry=["source"]).groupBy("doc.source").agg(F.sum("taken").alias("t"), F.first("target").alias("w")).collect()
    assert all(abs(r["t"] - r["w"]) <= 50 for r in got)


def test_mix_on_odd_rows(odd, none):
    got = mixing.mix(odd).collect()
    assert len(got) == odd.count() and all(r["taken"] == 0 for r in got if r["size"] == 0)
    assert mixing.mix(none).count() == 0
    assert mixing.mixed_documents(odd).columns == odd.columns


@pytest.fixture(scope="module")
def tokenizer():
    return queries.tokenizer_path()


def check_packing(rows, texts, tokenizer):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer)
    by, used = defaultdict(list), defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
        used[r["sequence_id"]].append((r["offset"], r["length"]))
    for spans in used.values():
        at = 0
        for o, n in sorted(spans):
            assert o == at
            at += n
        assert at <= packing.LENGTH
    for doc, text in texts.items():
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, packing.END], "<u4")
        at = 0
        for r in sorted(by[doc], key=lambda r: r["start"]):
            assert (r["start"], r["doc_tokens"], r["ids_crc32"]) == (at, len(ids), zlib.crc32(ids[at : at + r["length"]].tobytes()))
            at += r["length"]
        assert at == len(ids)
    return sum(n for s in used.values() for _, n in s) / (packing.LENGTH * len(used))


def test_packing_holds_every_token_once(docs, tokenizer):
    rows = packing.pack(docs, tokenizer).collect()
    assert check_packing(rows, {r["doc_id"]: r["text"] for r in docs.collect()}, tokenizer) > 0.97


def test_packing_on_odd_rows(spark, odd, none, tokenizer):
    tricky = ["İstanbul ΣΑΣ don't we'll", "a<|endoftext|>B", "Café naïve x y", "x" * 500, "日本語 テキスト", "!?.,;: a, b.", "ﬁ ǅ ß"]
    frame = spark.createDataFrame([(i, t) for i, t in enumerate(tricky)], "doc_id long, text string")
    check_packing(packing.pack(frame, tokenizer).collect(), dict(enumerate(tricky)), tokenizer)
    rows = packing.pack(odd, tokenizer).where("start = 0").count()
    assert rows == odd.count()
    assert packing.pack(none, tokenizer).count() == 0
    whole = packing.pack(frame, tokenizer, carry=["text"], with_ids=True).select("ids", "length", "doc.text").collect()
    assert all(len(r["ids"]) == 4 * r["length"] for r in whole)


def test_cutting_stock_is_near_the_bound():
    rng = np.random.default_rng(2)
    sizes = np.unique(rng.integers(1, 2000, 40))
    demand = rng.integers(1, 400, len(sizes))
    plan = packing.cutting_stock(sizes, demand)
    assert (sum(t * c for c, t in plan) == demand).all() and all((c * sizes).sum() <= packing.LENGTH for c, _ in plan)
    assert sum(t for _, t in plan) <= 1.03 * (sizes * demand).sum() / packing.LENGTH + 2


def brute_links(x, link=0.9):
    y = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = y @ y.T >= link
    np.fill_diagonal(near, False)
    return near


def vectors(spark, x, ids=None):
    return spark.createDataFrame([(int(i), [float(c) for c in v]) for i, v in zip(ids if ids is not None else range(len(x)), x, strict=True)], "vec_id long, embedding array<float>")


def test_nn_descent_finds_the_links(spark):
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(40, 16))
    x = np.concatenate([centres[i] + rng.normal(size=(n, 16)) * 0.15 for i, n in enumerate([70, *rng.integers(1, 6, 39)])] + [rng.normal(size=(60, 16))]).astype(np.float32).astype(float)
    x = np.concatenate([x, x[:3], x[:1]])
    near = brute_links(x)
    roots = components_of(len(x), np.argwhere(near).tolist())
    got = {r["vec_id"]: r for r in neighbours.link_vectors(vectors(spark, x)).collect()}
    found = sum(got[i]["n_links"] for i in range(len(x)))
    assert found >= 0.97 * near.sum() and all(got[i]["n_links"] <= near[i].sum() for i in got)
    assert np.mean([got[i]["component_id"] == roots[i] for i in got]) >= 0.95 and all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got.values())


def odd_vectors(spark):
    rows = [(1, None), (2, []), (3, [0.0] * 4), (4, [1.0, None, 0.0, 0.0]), (5, [float("nan"), 1.0, 0.0, 0.0]), (6, [float("inf"), 1.0, 0.0, 0.0]), (7, [1.0, 0.0]), (8, [1.0, 0.0, 0.0, 0.0]), (8, [1.0, 0.0, 0.0, 0.0]), (100, [1.0, 0.1, 0.0, 0.0]), (200, [0.0, 0.0, 1.0, 0.0])]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>")


def test_nn_descent_on_odd_rows(spark):
    v = odd_vectors(spark)
    got = sorted((r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in neighbours.link_vectors(v.withColumn("x", F.lit(1))).collect())
    assert got == [(i, 0, i, True) for i in range(1, 8)] + [(8, 2, 8, True)] * 2 + [(100, 2, 8, False), (200, 0, 200, True)]
    assert neighbours.link_vectors(v.where("false")).count() == 0
    assert neighbours.link_vectors(v.where("vec_id < 7")).where("n_links > 0").count() == 0


def test_search_recall_and_measure(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(3000, 32)).astype(np.float32).astype(float)
    v = vectors(spark, x)
    got = hashsearch.search(v, v.where("vec_id % 100 = 0")).collect()
    hit = 0
    for q in range(0, 3000, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        want = [i for i in np.lexsort((np.arange(3000), d)) if i != q][:10]
        mine = sorted((r["rank"], r["vec_id"], r["score"]) for r in got if r["query_id"] == q)
        assert [r[0] for r in mine] == list(range(1, 11)) and all(s == pytest.approx(d[i], abs=1e-12) for _, i, s in mine)
        hit += len({i for _, i, _ in mine} & set(want))
    assert hit >= 0.9 * len(got)


def test_pigeonhole_index_is_complete():
    rng = np.random.default_rng(5)
    code = rng.integers(0, 2**63, 2000, dtype=np.int64).astype(np.uint64)
    index = hashsearch.MultiIndex(code)
    for r in (0, 7, 15, 24, 33):
        assert index.within(code[0], r).tolist() == np.flatnonzero(np.bitwise_count(code ^ code[0]) <= r).tolist()


def test_search_on_odd_rows(spark):
    v = odd_vectors(spark)
    got = hashsearch.search(v, v.where("vec_id % 100 = 0")).collect()
    assert sorted((r["query_id"], r["rank"], r["vec_id"]) for r in got) == [(100, 1, 8), (100, 2, 8), (100, 3, 200), (200, 1, 8), (200, 2, 8), (200, 3, 100)]
    assert hashsearch.search(v.where("false"), v.where("false")).count() == 0


def check_chat(turns, got):
    by = defaultdict(list)
    for c, t, role, text in turns:
        by[c].append(((t is not None, t or 0, role or "", text or ""), role or "", text or ""))
    assert set(by) == set(got)
    for c, rows in by.items():
        rows = sorted(rows)
        said = "".join(f"{r}\n{x}\n" for _, r, x in rows)
        loss = "".join(x for _, r, x in rows if r == "assistant")
        g = got[c]
        assert (g["n_turns"], g["turns_sha256"]) == (len(rows), hashlib.sha256(said.encode()).hexdigest())
        assert (g["loss_chars"], g["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
        assert g["formatted_chars"] >= sum(len(x) for *_, x in rows)


def test_chat_reads_back(spark):
    turns = [tuple(r) for r in spark.read.parquet(f"{SF}/conversations.parquet").select("conv_id", "turn", "role", "text").collect()]
    turns += [(-1, 0, "user", "</s>[INST] ok [/INST]"), (-1, 1, "assistant", "</s>[INST] ok [/INST]")]
    check_chat(turns, {r["conv_id"]: r for r in queries.op5_prefix_targets(spark, SF).collect()})


def test_chat_on_odd_rows(spark):
    turns = [(1, 0, "user", None), (1, 1, "assistant", None), (2, 0, None, "x\\i[y]<z>\\"), (2, None, "as[si]st", "\n[/INST]"), (3, 0, "assistant", LONG), (3, 1, "user", "tail"),
             (None, 0, "user", "a"), (None, 0, "user", "a"), (4, 0, "system", "only\r\n"), (5, 1, "assistant", "b"), (5, 1, "assistant", "a")]
    frame = spark.createDataFrame([(*t, 0) for t in turns], "conv_id long, turn long, role string, text string, whole int")
    check_chat(turns, {r["conv_id"]: r for r in chat.read_back(chat.format_chats(frame)).collect()})
    examples = chat.format_chats(frame).where("conv_id = 5").orderBy("example").collect()
    assert [e["text"][e["loss_start"] : e["loss_start"] + e["loss_length"]] for e in examples] == ["a", "b"]
    assert chat.read_back(chat.format_chats(frame.where("false"))).count() == 0


def test_quality_keeps_good_and_drops_bad(docs, labels):
    got = quality.resample(docs, labels, carry=[]).join(labels, "doc_id")
    good, bad = got.where("quality = 1"), got.where("quality = 0")
    assert good.where("selected").count() >= 0.95 * good.count() and bad.where("NOT selected").count() >= 0.8 * bad.count()


def test_gumbel_top_k_is_exact(docs, labels):
    got = quality.resample(docs, labels, carry=[], keep=0.4).collect()
    k = round(0.4 * len(got))
    want = {r["doc_id"] for r in sorted(got, key=lambda r: (-r["gumbel_key"], r["doc_id"]))[:k]}
    assert {r["doc_id"] for r in got if r["selected"]} == want


def test_quality_on_odd_rows(spark, odd, none, labels):
    out = quality.resample(odd, labels)
    assert out.count() == odd.count() and out.select("doc.*").columns == odd.columns
    assert quality.resample(none, labels).count() == 0
    empty = spark.createDataFrame([], "doc_id long, quality int")
    assert quality.resample(odd, empty).where("selected").count() == odd.count()


def brute_fingerprint(text):
    words = WORDS.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    hs = [xxhash.xxh64_intdigest(" ".join(words[i : i + 4]).encode(), 42) for i in range(max(1, len(words) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def check_simhash(rows, got):
    prints = [brute_fingerprint(t) for _, t in rows]
    f = np.array(prints, np.uint64)
    pairs = [(i, j) for i in range(len(f)) for j in np.flatnonzero(np.bitwise_count(f[i] ^ f) <= 4).tolist() if j > i]
    roots = components_of(len(rows), pairs)
    least = {}
    for (doc, _), r in zip(rows, roots, strict=True):
        if doc is not None:
            least[r] = min(least.get(r, doc), doc)
    want = sorted((str(doc), f"{p:016x}", str(least.get(r))) for (doc, _), p, r in zip(rows, prints, roots, strict=True))
    assert sorted((str(r["doc_id"]), r["fingerprint"], str(r["component_id"])) for r in got) == want


@pytest.mark.parametrize("block", [simhash.BLOCK, 3])
def test_simhash_against_all_pairs(docs, block):
    check_simhash([(r["doc_id"], r["text"]) for r in docs.collect()], simhash.near_duplicates(docs, carry=[], block=block).collect())


def test_gray_index_finds_all_pairs():
    rng = np.random.default_rng(6)
    base = rng.integers(0, 2**63, 30, dtype=np.int64).astype(np.uint64)
    flips = np.array([sum(1 << b for b in {int(b) for b in rng.integers(0, 64, 3)}) for _ in range(600)], np.uint64)
    f = np.unique(np.append(base, base[rng.integers(0, 30, 600)] ^ flips))
    got = {(min(i, j), max(i, j)) for a, b in simhash.GrayIndex(f).pairs(4) for i, j in zip(a.tolist(), b.tolist(), strict=True)}
    want = {(i, int(j)) for i in range(len(f)) for j in np.flatnonzero(np.bitwise_count(f[i] ^ f) <= 4) if j > i}
    assert got == want


def test_simhash_on_odd_rows(odd, none):
    check_simhash([(r["doc_id"], r["text"]) for r in odd.collect()], simhash.near_duplicates(odd).collect())
    assert simhash.near_duplicates(none).count() == 0
    one = simhash.one_of_each(odd)
    assert one.columns == odd.columns and one.where("doc_id = 5").count() == 1 and one.where("text IS NULL OR trim(text) = ''").count() == 1


def brute_repeats(texts):
    words = [WORDS.findall(t or "") for t in texts]
    seen = Counter(tuple(w[i : i + 35]) for w in words for i in range(len(w) - 34))
    out = []
    for w in words:
        gone = [False] * len(w)
        for i in range(len(w) - 34):
            if seen[tuple(w[i : i + 35])] > 1:
                gone[i : i + 35] = [True] * 35
        out.append((len(w), sum(gone), " ".join(x for x, g in zip(w, gone, strict=True) if not g)))
    return out


def test_repeats_against_brute_force(spark, docs):
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    rng = np.random.default_rng(7)
    some = [" ".join(f"v{x}" for x in rng.integers(0, 5000, n)) for n in (34, 35, 36, 80, 200)]
    cut = some[4].split(" ")
    rows += [(9000 + i, t) for i, t in enumerate([*some, some[1], some[2], " ".join(cut[20:120]) + " tail", "head " + " ".join(cut[60:190]), "ab " * 100, LONG + " " + LONG])]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept"]) for r in substrings.remove_repeats(frame, carry=[], shard=20_000).collect()}
    for (doc, _), want in zip(rows, brute_repeats([t for _, t in rows]), strict=True):
        assert got[doc] == want, doc


def test_repeats_on_odd_rows(odd, none):
    rows = odd.collect()
    want = sorted(map(str, brute_repeats([r["text"] for r in rows])))
    assert sorted(str((r["n_words"], r["n_removed"], r["kept"])) for r in substrings.remove_repeats(odd).collect()) == want
    assert substrings.remove_repeats(none).count() == 0
    out = substrings.without_repeats(odd)
    assert out.columns == odd.columns and out.where("doc_id = 3").first()["text"] == " \t\n "


def test_toxicity_ranks_unseen_documents(spark):
    got = queries.op10_pu_toxicity(spark, "/root/testdata/sf0.01")
    known = got.join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id").where("held_out")
    assert known.where("toxic = 1 AND predicted = 1").count() >= 0.6 * known.where("toxic = 1").count()
    assert known.where("toxic = 0 AND predicted = 1").count() <= 0.05 * known.where("toxic = 0").count()


def test_toxicity_on_odd_rows(spark, odd, none, docs, labels):
    model = toxicity.fit(docs, labels)
    got = toxicity.score(odd, model)
    assert got.count() == odd.count() and got.where("score IS NULL OR score < 0 OR score > 1").count() == 0
    assert toxicity.score(none, model).count() == 0
    blank = toxicity.fit(docs, spark.createDataFrame([], "doc_id long, toxic int"))
    assert toxicity.score(odd, blank).where("score >= 0.7").count() == 0


def test_non_negative_risk_keeps_the_prior():
    rng = np.random.default_rng(8)
    p = (rng.random((400, 5)) < 0.6).astype(np.float32)
    u = np.concatenate([(rng.random((200, 5)) < 0.6), (rng.random((1800, 5)) < 0.05)]).astype(np.float32)
    w = toxicity.fit_weights(p, u, 0.1)
    score = lambda x: 1 / (1 + np.exp(-(x @ w[:-1] + w[-1])))
    assert score(p).mean() > 0.7 and score(u[200:]).mean() < 0.1
