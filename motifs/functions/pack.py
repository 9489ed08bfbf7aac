"""Compact keys: the spanning tree and the other edges of a normal form, folded into three integers."""

from __future__ import annotations

from .canon import Pattern, edge_sequence_form, normal_form


def fold(digits) -> tuple[int, int]:
    """(largest digit, value of the digits in base largest + 1, first digit lowest)."""
    top = max(digits, default=0)
    value = 0
    for d in reversed(digits):
        value = value * (top + 1) + d
    return top, value


def unfold(top: int, value: int, length: int) -> list[int]:
    """The digits again; as the length is known, zeros at the end come back too."""
    out = []
    for _ in range(length):
        value, d = divmod(value, top + 1)
        out.append(d)
    return out


def tree_vectors(pattern: Pattern, directed: bool = False):
    """(vertex labels, parent of each later vertex, label of the edge to it, other edges as (larger, smaller, label)).

    The parent is the lowest earlier neighbour. In the directed variant an edge label is doubled, plus one
    where the edge runs from the later to the earlier vertex.
    """
    labels, edges = pattern
    by_late: dict[int, list] = {}
    for u, v, l in edges:
        late, early = max(u, v), min(u, v)
        by_late.setdefault(late, []).append((early, 2 * l + (u > v) if directed else l))
    parents, ties, others = [], [], []
    for late in range(1, len(labels)):
        first, *rest = sorted(by_late[late])
        parents.append(first[0])
        ties.append(first[1])
        others += [(late, early, l) for early, l in rest]
    return list(labels), parents, ties, sorted(others)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = data[at]
        value |= (byte & 127) << shift
        at, shift = at + 1, shift + 7
        if byte < 128:
            return value, at


def fields(pattern: Pattern, directed: bool = False) -> tuple[int, ...]:
    """(|V|, |E|, largest parent digit, largest vertex label, largest edge label, three folded integers)."""
    labels, parents, ties, others = tree_vectors(pattern, directed)
    place = parents + [x for late, early, _ in others for x in (late, early)]
    (mp, p), (mv, v), (me, e) = fold(place), fold(labels), fold(ties + [l for *_, l in others])
    return len(labels), len(pattern[1]), mp, mv, me, p, v, e


def _pointed(ends: list) -> list:
    """Edges (earlier, later, doubled label) with their way again."""
    return [(v, u, l // 2) if l % 2 else (u, v, l // 2) for u, v, l in ends]


def encode(pattern: Pattern, directed: bool = False) -> bytes:
    """Key of a normal form. Equal keys exactly for equal normal forms."""
    *head, p, v, e = fields(pattern, directed)
    out = b"".join(map(_varint, head))
    for x in (p, v, e):
        raw = x.to_bytes((x.bit_length() + 7) // 8, "big")
        out += _varint(len(raw)) + raw
    return out


def decode(key: bytes, directed: bool = False) -> Pattern:
    at, head = 0, []
    for _ in range(5):
        n, at = _read(key, at)
        head.append(n)
    values = []
    for _ in range(3):
        n, at = _read(key, at)
        values.append(int.from_bytes(key[at : at + n], "big"))
        at += n
    nv, ne, mp, mv, me = head
    labels = unfold(mv, values[1], nv)
    place = unfold(mp, values[0], nv - 1 + 2 * (ne - nv + 1))
    ties = unfold(me, values[2], ne)
    ends = [(place[i], i + 1, ties[i]) for i in range(nv - 1)]
    rest = place[nv - 1 :]
    ends += [(rest[2 * k + 1], rest[2 * k], ties[nv - 1 + k]) for k in range(ne - nv + 1)]
    if directed:
        ends = _pointed(ends)
    return tuple(labels), tuple(sorted(ends))


def encode_tree(pattern: Pattern) -> bytes:
    """Key of a pattern without cycles: the number of edges need not be said."""
    labels, parents, ties, others = tree_vectors(pattern)
    if others:
        raise ValueError("not a tree")
    out = _varint(len(labels))
    for top, value in (fold(parents), fold(labels), fold(ties)):
        raw = value.to_bytes((value.bit_length() + 7) // 8, "big")
        out += _varint(top) + _varint(len(raw)) + raw
    return out


def encode_raw(pattern: Pattern, word: int = 32, directed: bool = False) -> bytes:
    """The same vectors one fixed word each, behind two counts: keys without compression."""
    labels, parents, ties, others = tree_vectors(pattern, directed)
    digits = [len(labels), len(pattern[1]), *labels, *parents, *ties, *[x for o in others for x in o]]
    return b"".join(x.to_bytes(word // 8, "big") for x in digits)


def decode_raw(key: bytes, word: int = 32, directed: bool = False) -> Pattern:
    w = word // 8
    digits = [int.from_bytes(key[i : i + w], "big") for i in range(0, len(key), w)]
    nv, ne = digits[:2]
    labels, rest = digits[2 : 2 + nv], digits[2 + nv :]
    edges = [(rest[i], i + 1, rest[nv - 1 + i]) for i in range(nv - 1)]
    others = rest[2 * (nv - 1) :]
    edges += [(others[3 * k + 1], others[3 * k], others[3 * k + 2]) for k in range(ne - nv + 1)]
    if directed:
        edges = _pointed(edges)
    return tuple(labels), tuple(sorted(edges))


def bits(pattern: Pattern) -> int:
    """Bits of the three folded integers."""
    return sum(x.bit_length() for x in fields(pattern)[5:])


def ratio(pattern: Pattern, word: int = 32) -> float:
    """Raw bits over packed bits."""
    return raw_bits(pattern, word) / max(bits(pattern), 1)


def raw_bits(pattern: Pattern, word: int = 32) -> int:
    """Bits of the vectors at one word a digit: three per edge and one more."""
    return (3 * len(pattern[1]) + 1) * word


def key_of(labels, edges, packed: bool = True, directed: bool = False, form: str = "adjacency") -> bytes:
    """Key of a pattern as it comes. form: "adjacency", or "edge_sequence" (undirected), which the same packer takes."""
    form = edge_sequence_form(labels, edges) if form == "edge_sequence" else normal_form(labels, edges, directed)
    return key(form, packed, directed)


def key(form: Pattern, packed: bool = True, directed: bool = False) -> bytes:
    """Key of a pattern in either normal form: packed, or one word a digit."""
    return encode(form, directed) if packed else encode_raw(form, directed=directed)


def pattern_of(key: bytes, packed: bool = True, directed: bool = False) -> Pattern:
    return decode(key, directed) if packed else decode_raw(key, directed=directed)
