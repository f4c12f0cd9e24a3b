"""Containment between positive conjunctive bodies by a containment mapping.

``contains(outer, inner)`` asks whether every answer of ``inner`` is an answer
of ``outer``.  It holds iff the symbols of ``outer`` can be mapped to those of
``inner`` so that heads and parameters agree and each atom lands on an atom.
With negation or comparisons the general problem is harder; there only the
syntactic test (the outer body's atoms are a subset) is offered.
"""

from __future__ import annotations

from patternmine.model import Branch, Lit, Match, Param


def _extend(mapping: dict, pairs) -> dict | None:
    out = dict(mapping)
    for a, b in pairs:
        if isinstance(a, (Lit, Param)):
            if a != b:
                return None
        elif out.setdefault(a, b) != b:
            return None
    return out


def containment_mapping(outer: Branch, inner: Branch) -> dict | None:
    """A witness, or None."""
    if len(outer.head) != len(inner.head):
        return None
    if any(not isinstance(a, Match) for a in (*outer.atoms, *inner.atoms)):
        inside = set(outer.atoms) <= set(inner.atoms) and outer.head == inner.head
        return {s: s for s in outer.symbols} if inside else None
    start = _extend({}, zip(outer.head, inner.head, strict=True))

    def search(k: int, mapping: dict) -> dict | None:
        if k == len(outer.atoms):
            return mapping
        atom = outer.atoms[k]
        for target in inner.atoms:
            if target.predicate == atom.predicate and len(target.terms) == len(atom.terms):
                grown = _extend(mapping, zip(atom.terms, target.terms, strict=True))
                if grown is not None and (found := search(k + 1, grown)) is not None:
                    return found
        return None

    return None if start is None else search(0, start)


def contains(outer: Branch, inner: Branch) -> bool:
    return containment_mapping(outer, inner) is not None
