"""Normal forms, containment, keys, statistics, local mining and recount against brute force and hand fixtures."""

import random
from fractions import Fraction
from itertools import permutations
from math import comb

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from motifs.functions import canon, pack, stats
from motifs.operators.lattice import links
from motifs.operators.localgraphs import LocalGraphs
from motifs.operators.localminer import BruteMiner, EmbeddingMiner, Nodes, TreeFirstMiner
from motifs.operators.refine import recount

A, B, C, D, E = range(5)
X, Y = 0, 1
G1 = ((A, A, B, C), ((0, 1, X), (0, 2, X), (1, 2, X), (2, 3, Y)))
G2 = ((A, A, B, C), ((0, 1, X), (0, 2, X), (2, 3, Y)))
G3 = ((A, B, B, C), ((0, 1, X), (1, 2, X), (2, 3, Y)))


def random_pattern(r, n, directed=False, labels=2):
    es = {}
    for i in range(1, n):
        j = r.randrange(i)
        es[(j, i) if not directed or r.random() < 0.5 else (i, j)] = r.randrange(2)
    for _ in range(r.randrange(3)):
        a, b = sorted(r.sample(range(n), 2))
        if (a, b) not in es and (b, a) not in es:
            es[a, b] = r.randrange(2)
    return tuple(r.randrange(labels) for _ in range(n)), tuple((u, v, l) for (u, v), l in es.items())


@pytest.mark.parametrize("directed", [False, True])
def test_normal_form_is_the_same_for_relabelled_copies(directed):
    r = random.Random(3)
    for _ in range(150):
        g = random_pattern(r, r.randrange(2, 7), directed)
        p = list(range(len(g[0])))
        r.shuffle(p)
        h = tuple(g[0][p.index(i)] for i in range(len(p))), tuple((p[u], p[v], l) for u, v, l in g[1])
        assert canon.normal_form(*g, directed) == canon.normal_form(*h, directed)


def test_normal_forms_of_both_families_tell_patterns_apart_alike():
    r = random.Random(4)
    gs = [random_pattern(r, r.randrange(2, 5)) for _ in range(120)]
    for a in gs:
        for b in gs[:40]:
            assert (canon.normal_form(*a) == canon.normal_form(*b)) == (canon.edge_sequence_form(*a) == canon.edge_sequence_form(*b))


def brute_contains(p, g):
    edges = {(min(u, v), max(u, v)): l for u, v, l in g[1]}
    for m in permutations(range(len(g[0])), len(p[0])):
        if all(g[0][m[i]] == x for i, x in enumerate(p[0])) and all(edges.get((min(m[u], m[v]), max(m[u], m[v]))) == l for u, v, l in p[1]):
            return True
    return False


def test_containment_against_permutations():
    r = random.Random(5)
    for _ in range(300):
        p, g = random_pattern(r, r.randrange(2, 5)), random_pattern(r, r.randrange(2, 6))
        assert canon.contains(p, canon.view(*g)) == brute_contains(p, g)


def test_shapes_of_containment():
    path, triangle = ((A, A, A), ((0, 1, X), (1, 2, X))), ((A, A, A), ((0, 1, X), (1, 2, X), (0, 2, X)))
    star = ((A, A, A, A), ((0, 1, X), (0, 2, X), (0, 3, X)))
    has = lambda p, g: canon.contains(p, canon.view(*g))
    assert has(path, triangle) and not has(triangle, path) and not has(star, ((A,) * 4, ((0, 1, X), (1, 2, X), (2, 3, X))))
    assert not has(((B, A, A), ((0, 1, X), (0, 2, X))), ((B, A), ((0, 1, X),)))
    assert not has(((A, B), ((0, 1, Y),)), ((A, B), ((0, 1, X),)))
    assert has(((A, B), ((0, 1, X),)), ((C, C, A, B), ((0, 1, X), (2, 3, X))))
    two = ((A, B, A, B), ((0, 1, X), (2, 3, X)))
    assert not has(two, ((A, B), ((0, 1, X),))) and has(two, two)


def test_packed_key_of_the_worked_case():
    p = ((2, 1, 0, 0), ((0, 1, 1), (0, 2, 0), (1, 3, 0), (1, 2, 1)))
    assert pack.fields(p) == (4, 4, 2, 2, 1, 144, 5, 9)
    assert pack.bits(p) == 15 and pack.raw_bits(p, 32) == 416
    assert pack.decode(pack.encode(p))[0] == (2, 1, 0, 0)


@given(st.lists(st.integers(0, 10**6), max_size=30))
def test_fold_reads_back(digits):
    top, value = pack.fold(digits)
    assert pack.unfold(top, value, len(digits)) == digits


@settings(max_examples=60)
@given(st.integers(0, 10**6), st.booleans())
def test_keys_read_back_and_differ(seed, directed):
    r = random.Random(seed)
    p = canon.normal_form(*random_pattern(r, r.randrange(2, 8), directed, labels=50), directed)
    q = canon.normal_form(*random_pattern(r, r.randrange(2, 8), directed, labels=50), directed)
    assert pack.decode(pack.encode(p, directed), directed) == p
    assert (pack.encode(p, directed) == pack.encode(q, directed)) == (p == q)
    if not directed:
        assert pack.decode_raw(pack.encode_raw(p)) == p


def exact_tail(n, p, k):
    p = Fraction(p)
    return sum(comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k, n + 1))


def test_binomial_tails_are_exact():
    for n in (1, 7, 30, 60):
        for f in range(n + 1):
            for k in range(n + 2):
                assert stats.binom_tail(n, f / n, k) == pytest.approx(float(exact_tail(n, Fraction(f, n), k)), abs=1e-12)
    assert 0 <= stats.binom_tail(10**6, 0.1, 100_500) <= 1


def test_bounds_and_floors_of_the_worked_cases():
    assert [stats.win_elsewhere_bound(f, 0, [10] * 3, "0.4") for f in (1, 2, 3, 4)] == pytest.approx([0.0255903968, 0.2417477632, 0.7007785632, 1.2354387968])
    rhos = ("0", ".0125", ".05", ".2", ".4", ".8", "1")
    assert [stats.report_floor(0, [10] * 3, "0.4", r) for r in rhos] == [1, 1, 2, 2, 3, 4, 4]
    rhos = ("0", ".00625", ".0125", ".05", ".1", ".2", ".4", ".8", "1")
    assert [stats.report_floor(0, [150] * 100, ".1", r) for r in rhos] == [1, 5, 5, 6, 6, 7, 7, 8, 15]
    assert [stats.report_floor(0, [1500] * 10, ".1", r) for r in rhos] == [1, 116, 118, 122, 125, 128, 131, 135, 150]
    assert stats.min_count("0.07", 100) == 7 and stats.min_count("0", 5) == 1


def test_three_graphs_by_hand():
    gs = [G1, G2, G3]
    every = {f.pattern: f.count for f in BruteMiner().mine(LocalGraphs.of_lists(gs), 1, 1, None, Nodes())}
    assert sorted((len(p[1]), n) for p, n in every.items()) == sorted([(1, 3)] * 2 + [(1, 2), (1, 1)] + [(2, 2)] * 2 + [(2, 1)] * 3 + [(3, 2)] + [(3, 1)] * 3 + [(4, 1)])
    nodes = Nodes()
    found = list(EmbeddingMiner().mine(LocalGraphs.of_lists(gs), 2, 1, None, nodes))
    assert nodes.frequent == 6 and nodes.losers == 7 and len(found) == 13
    assert sorted(f.count for f in found if f.frequent) == [2, 2, 2, 2, 3, 3]


@pytest.mark.parametrize("directed", [False, True])
def test_miners_agree_with_enumeration(directed):
    r = random.Random(6)
    gs = [random_pattern(r, r.randrange(2, 6), directed) for _ in range(40)] + [((), ()), ((A,), ())]
    for least in (1, 4, 9):
        got = [{f.pattern: f.count for f in m.mine(LocalGraphs.of_lists(gs, directed), least, least, 4, Nodes())} for m in (EmbeddingMiner(), TreeFirstMiner(), BruteMiner())]
        assert got[0] == got[1] == got[2]


def test_guard_fails_loudly():
    with pytest.raises(OverflowError):
        list(EmbeddingMiner(max_patterns=2).mine(LocalGraphs.of_lists([G1, G2]), 1, 1, None, Nodes()))


R0 = ((A, B), ((0, 1, X),))
R1 = ((A, B, C), ((0, 1, X), (1, 2, X)))
R2 = ((A, B, D), ((0, 1, X), (0, 2, X)))
R3 = ((A, B, C, D), ((0, 1, X), (1, 2, X), (0, 3, X)))
R4 = ((A, B, C, E), ((0, 1, X), (1, 2, X), (2, 3, X)))
OTHERS = [((C, D), ((0, 1, X),)), ((C, D), ((0, 1, Y),)), ((D, D), ((0, 1, Y),))]


@pytest.mark.parametrize(("graphs", "patterns", "counts", "tests"), [
    ([R3, R1, R2, R0, R3, *OTHERS], [R0, R1, R2, R3], [5, 3, 3, 2], {"scan": 32, "down": 20, "up": 19}),
    ([R4, R0, R0, R0, R0, *OTHERS], [R0, R1, R4], [5, 1, 1], {"scan": 24, "down": 14, "up": 17}),
])
def test_recount_orders_by_hand(graphs, patterns, counts, tests):
    patterns = [canon.normal_form(*p) for p in patterns]
    for strategy, n in tests.items():
        for parents in ("all", "maximal"):
            got, effort = recount(graphs, patterns, strategy, parents)
            assert [got[p] for p in patterns] == counts
        assert effort.tests == n


def test_gap_in_the_lattice_is_bridged():
    r0, r3 = canon.normal_form(*R0), canon.normal_form(*R3)
    assert links([r0, r3])[r3] == {r0}


def test_text_of_shapes():
    v, e = list("abcd"), list("xy")
    assert canon.text(((1, 0), ((0, 1, 0),)), v, e) == "a-x-b"
    assert canon.text(((0, 1, 2), ((0, 1, 0), (0, 2, 1))), v, e) == "a(-x-b,-y-c)"
    assert canon.text(((0, 1, 2, 3), ((0, 1, 0), (1, 2, 1), (2, 3, 0))), v, e) == "a-x-b-y-c-x-d"
    assert canon.text(((0, 1, 2), ((0, 1, 0), (1, 2, 0), (0, 2, 0))), v, e) == "oa-x-b-x-c-x-a"
