"""Kinds of relationships: codes, connectors, inverses, composition tables and preference tiers.

Codes 1-5 are the kinds of schema edges, 6-8 those that only paths can have, 9-14 the Possibly forms of 3-8.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import product

ISA, MAYBE, HAS, PARTOF, ASSOC, SHSUB, SHSUP, INDIR = range(1, 9)
PRIMARY = (ISA, MAYBE, HAS, PARTOF, ASSOC)
PLAIN = (*PRIMARY, SHSUB, SHSUP, INDIR)
KINDS = tuple(range(1, 15))

# Names, connectors and inverses of the kinds.
NAMES = {1: "ISA", 2: "MAYBE", 3: "HAS", 4: "PARTOF", 5: "ASSOC", 6: "SHSUB", 7: "SHSUP", 8: "INDIR"}
NAMES |= {k + 6: NAMES[k] + "?" for k in range(3, 9)}
GLYPHS = {1: "@>", 2: "<@", 3: "$>", 4: "<$", 5: ".", 6: ".SB", 7: ".SP", 8: ".."}
GLYPHS |= {k + 6: GLYPHS[k] + "*" for k in range(3, 9)}
INVERSE = {1: 2, 2: 1, 3: 4, 4: 3, 5: 5, 6: 6, 7: 7, 8: 8}
INVERSE |= {k + 6: INVERSE[k] + 6 for k in range(3, 9)}

#: Tiers of (part, association, sharing, indirect) relationships; subclass relationships are always in tier 0.
ORDER_PRESETS = {
    "tied_assoc_share": (1, 2, 2, 3),
    "assoc_first": (1, 2, 3, 4),
    "share_first": (1, 3, 2, 4),
    "part_assoc_tied": (1, 1, 2, 3),
    "assoc_over_part": (2, 1, 3, 4),
}
DEFAULT_ORDER = "tied_assoc_share"
#: Groups of kinds, and orders that are no weak orders, as pairs of a better and a worse group.
GROUPS = {"sub": (1, 2), "part": (3, 4, 9, 10), "assoc": (5, 11), "share": (6, 7, 12, 13), "indirect": (8, 14)}
PARTIAL_PRESETS = {
    "assoc_aside": (
        ("sub", "part"), ("sub", "assoc"), ("sub", "share"), ("sub", "indirect"), ("part", "share"), ("part", "indirect"),
        ("assoc", "indirect"), ("share", "indirect"),
    ),
    "share_aside": (
        ("sub", "part"), ("sub", "assoc"), ("sub", "share"), ("sub", "indirect"), ("part", "assoc"), ("part", "indirect"),
        ("assoc", "indirect"), ("share", "indirect"),
    ),
}
CON_PRESETS = ("standard", "no_share", "no_possibly")


def possibly(kind: int) -> int:
    return kind + 6 if 3 <= kind <= 8 else kind


def plain(kind: int) -> int:
    return kind - 6 if kind > 8 else kind


def is_possibly(kind: int) -> bool:
    return kind > 8


def compose_plain(a: int, b: int) -> int:
    """Kind of a step `a` followed by a step `b`, both without Possibly."""
    if ISA in (a, b):
        return a if b == ISA else b
    if MAYBE in (a, b):
        return MAYBE if a == b else possibly(a if b == MAYBE else b)
    if a == b and a in (HAS, PARTOF):
        return a
    # going down into parts and up again meets in shared parts, the other way round in shared wholes
    if a in (HAS, SHSUB) and b in (SHSUB, PARTOF) and (a, b) != (SHSUB, SHSUB):
        return SHSUB
    if a in (PARTOF, SHSUP) and b in (SHSUP, HAS) and (a, b) != (SHSUP, SHSUP):
        return SHSUP
    return INDIR


def compose(a: int, b: int) -> int:
    """Kind of a path of kind `a` followed by one of kind `b`; Possibly never goes away again."""
    c = compose_plain(plain(a), plain(b))
    return possibly(c) if is_possibly(a) or is_possibly(b) else c


def con_table(preset: str = "standard") -> dict[tuple[int, int], int]:
    """Composition of all pairs of kinds under one of the presets."""
    out = {}
    for a, b in product(KINDS, KINDS):
        c = compose(a, b)
        if preset == "no_share" and plain(c) in (SHSUB, SHSUP):
            c = INDIR + 6 * is_possibly(c)
        elif preset == "no_possibly":
            c = plain(c)
        elif preset not in CON_PRESETS:
            raise ValueError(f"no composition preset {preset!r}")
        out[a, b] = c
    return out


def tiers(preset: str | tuple[int, int, int, int] = DEFAULT_ORDER) -> dict[int, int]:
    """Tier of every kind, 0 the best; kinds of one tier are incomparable. Any weak order can be given as four numbers."""
    part, assoc, share, indirect = ORDER_PRESETS[preset] if isinstance(preset, str) else preset
    own = {ISA: 0, MAYBE: 0, HAS: part, PARTOF: part, ASSOC: assoc, SHSUB: share, SHSUP: share, INDIR: indirect}
    return {k: own[plain(k)] for k in KINDS}


def comparable(a: int, b: int, order: str = DEFAULT_ORDER) -> bool:
    t = tiers(order)
    return t[a] != t[b]


def partial_order(preset: str) -> frozenset[tuple[int, int]]:
    """(better, worse) pairs of kinds of one of the presets that are partial orders."""
    return frozenset((a, b) for better, worse in PARTIAL_PRESETS[preset] for a in GROUPS[better] for b in GROUPS[worse])


def heights(better: frozenset[tuple[int, int]], kinds=KINDS) -> dict[int, int]:
    """Length of the longest chain of better kinds above each kind; an error if the relation is no strict partial order."""
    above = {k: {a for a, b in better if b == k} for k in kinds}
    if any(k in above[k] or any(above[a] - above[k] for a in above[k]) for k in kinds):
        raise ValueError("the relation is not a strict partial order")
    out: dict[int, int] = {}
    for k in sorted(kinds, key=lambda k: len(above[k])):
        out[k] = 1 + max((out[a] for a in above[k]), default=-1)
    return out


def check_weak_order(better: set[tuple[int, int]], kinds=KINDS) -> dict[int, int]:
    """Tiers of a relation given as (better, worse) pairs; an error if incomparability is not transitive.

    Such a relation could make a better than b, b than c and c than a once lengths decide among incomparable kinds.
    """
    rank = {k: sum((a, k) in better for a in kinds) for k in kinds}
    levels = {v: i for i, v in enumerate(sorted(set(rank.values())))}
    out = {k: levels[rank[k]] for k in kinds}
    if any(((a, b) in better) != (out[a] < out[b]) for a, b in product(kinds, kinds)):
        raise ValueError("the relation is not a weak order")
    return out


@dataclass
class KindRegistry:
    """A table of kinds that other data models can extend with kinds of their own."""

    con: dict[tuple[int, int], int] = field(default_factory=con_table)
    tier: dict[int, int] = field(default_factory=tiers)
    weight: dict[int, int] = field(default_factory=lambda: {k: int(k > 2) for k in KINDS})
    names: dict[int, str] = field(default_factory=lambda: dict(NAMES))
    glyphs: dict[int, str] = field(default_factory=lambda: dict(GLYPHS))
    inverse: dict[int, int] = field(default_factory=lambda: dict(INVERSE))
    #: Kinds whose runs count as one step, and pairs that cost one more where they meet.
    merging: tuple[int, ...] = (HAS, PARTOF)
    turning: tuple[tuple[int, int], ...] = ((ISA, MAYBE), (MAYBE, ISA))
    #: (better, worse) pairs if the order is only partial; `tier` then holds heights, which decide nothing.
    better: frozenset[tuple[int, int]] | None = None

    @classmethod
    def of(cls, con: str = "standard", order: str | tuple | frozenset = DEFAULT_ORDER) -> KindRegistry:
        """`order` is the name of a preset, four tiers, or a set of (better, worse) pairs."""
        better = partial_order(order) if order in PARTIAL_PRESETS else order if isinstance(order, frozenset) else None
        return cls(con=con_table(con), tier=tiers(order) if better is None else heights(better), better=better)

    def beats(self, a: int, b: int) -> bool:
        return (a, b) in self.better if self.better is not None else self.tier[a] < self.tier[b]

    def reach(self, kind: int) -> set[int]:
        """The kinds that a path of this kind can have after any number of further edges."""
        out, new = set(), {kind}
        while new:
            out |= new
            new = {self.con[a, b] for a in new for b in PRIMARY} - out
        return out

    @property
    def kinds(self) -> tuple[int, ...]:
        return tuple(sorted(self.tier))

    def register(self, name: str, glyph: str, tier: int, rows: dict[int, int], columns: dict[int, int], inverse: int | None = None, weight: int = 1, merges: bool = False) -> int:
        """Adds a kind: `rows[k]` is its composition with k behind it, `columns[k]` with k before it; returns its code."""
        code = max(self.tier) + 1
        for k in self.kinds:
            self.con[code, k] = rows.get(k, INDIR)
            self.con[k, code] = columns.get(k, INDIR)
        self.con[ISA, code] = self.con[code, ISA] = code
        self.con[code, code] = rows.get(code, code if merges else INDIR)
        self.tier[code], self.weight[code], self.names[code], self.glyphs[code] = tier, weight, name, glyph
        self.inverse[code] = code if inverse is None else inverse
        if inverse is not None:
            self.inverse[inverse] = code
        if merges:
            self.merging = (*self.merging, code)
        return code


def adjust(last: int | None, kind: int, registry: KindRegistry | None = None) -> int:
    """What meeting `kind` right after an edge of kind `last` adds to the semantic length."""
    merging, turning = (registry.merging, registry.turning) if registry else ((HAS, PARTOF), ((ISA, MAYBE), (MAYBE, ISA)))
    return (last, kind) in turning if last is not None and last != kind else -(last == kind and kind in merging)


def word_label(word, registry: KindRegistry | None = None) -> tuple[int, int]:
    """(kind, semantic length) of a sequence of edge kinds, step by step."""
    registry = registry or KindRegistry()
    kind, length, last = ISA, 0, None
    for k in word:
        kind = registry.con[kind, k]
        length += registry.weight[k] + int(adjust(last, k, registry))
        last = k
    return kind, length


def restructured_length(word) -> int:
    """Semantic length by its two-step definition: collapse runs, then drop one step of each alternation of ISA and MAYBE."""
    flat = [k for i, k in enumerate(word) if k == ASSOC or i == 0 or word[i - 1] != k]
    length, at = 0, 0
    while at < len(flat):
        n = 1
        if flat[at] in (ISA, MAYBE):
            while at + n < len(flat) and flat[at + n] in (ISA, MAYBE):
                n += 1
            length += n - 1
        else:
            length += 1
        at += n
    return length
