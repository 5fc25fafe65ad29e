"""Key sets of several queries brought together."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

from keysplit.functions.terms import KeyTerm, meet, refines


class _Any(frozenset):
    """No wish: selections, projections and unions go with every key set."""

    def __repr__(self) -> str:
        return "ANY"


ANY = _Any()
NONE: frozenset[KeyTerm] = frozenset()


def is_any(keys: frozenset) -> bool:
    return isinstance(keys, _Any)


def pruned(terms: set[KeyTerm]) -> frozenset[KeyTerm]:
    """Without terms that are functions of others in the set: they split nothing further."""
    return frozenset(t for t in terms if not any(u != t and refines(u, t) for u in terms))


def reconcile(p: frozenset[KeyTerm], q: frozenset[KeyTerm], depth: str = "full") -> frozenset[KeyTerm]:
    """The largest known key set that suits both; NONE if there is none."""
    if is_any(p):
        return q
    if is_any(q):
        return p
    return pruned({t for a in p for b in q if (t := meet(a, b, depth)) is not None})


def compatible(split: frozenset[KeyTerm], needed: frozenset[KeyTerm]) -> bool:
    """Does a split on these terms keep together what a query with these keys needs together?"""
    if is_any(needed):
        return True
    return bool(split) and bool(needed) and all(any(refines(k, t) for k in needed) for t in split)


def subsets(keys: frozenset[KeyTerm]) -> Iterator[frozenset[KeyTerm]]:
    """Non-empty subsets, small ones first; each suits whatever the whole set suits."""
    terms = sorted(keys)
    for n in range(1, len(terms) + 1):
        for chosen in combinations(terms, n):
            yield frozenset(chosen)
