"""The term algebra against functional dependence on numbers."""

import itertools

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from keysplit.functions.splitter import Capability, restrict
from keysplit.functions.terms import Div, KeyTerm, Mask, Mod, Offset, Opaque, Prefix, Rem, Shift, Trunc, meet, partition, refines, term
from keysplit.plans.reconcile import ANY, NONE, compatible, reconcile, subsets

VALUES = [*range(-300, 300), 1000, 4095, -4095, 65535, 65536, -65536, 2**31, 2**31 + 17, -(2**31) - 17]
STEPS = st.one_of(st.integers(1, 24).map(Div), st.integers(-255, 255).map(Mask), st.integers(2, 24).map(Mod), st.integers(2, 24).map(Rem), st.integers(0, 4).map(Shift), st.integers(-9, 9).map(Offset))
TERMS = st.tuples(st.lists(STEPS, max_size=3), st.booleans()).map(lambda x: term("a", *x[0], unsigned=x[1]))


def value(t: KeyTerm, x: int) -> int:
    rest = lambda v, p: abs(v) % p * (1 if v >= 0 else -1)
    for s in t.steps:
        x = {"div": lambda v, p: (v - rest(v, p)) // p, "mask": lambda v, m: v & m, "mod": lambda v, p: v % p, "rem": rest, "shift": lambda v, k: v >> k, "offset": lambda v, c: v + c}[s.kind](x, s.arg)
    return x


def depends(fine: KeyTerm, coarse: KeyTerm) -> bool:
    seen = {}
    values = [x for x in VALUES if x >= 0] if fine.unsigned or coarse.unsigned else VALUES  # of one attribute
    return all(seen.setdefault(value(fine, x), value(coarse, x)) == value(coarse, x) for x in values)


@settings(max_examples=300, deadline=None)
@given(TERMS, TERMS)
def test_refines_is_sound(f, g):
    if refines(f, g):
        assert depends(f, g)


@settings(max_examples=300, deadline=None)
@given(TERMS, TERMS)
def test_meet_is_a_function_of_both_and_commutes(f, g):
    m = meet(f, g)
    assert m == meet(g, f) or {m, meet(g, f)} == {f, g}
    if m is not None:
        whole = KeyTerm("a", m.steps, f.unsigned or g.unsigned)
        assert depends(f, whole) and depends(g, whole)


@settings(max_examples=300, deadline=None)
@given(st.lists(STEPS, max_size=4), st.booleans())
def test_canonical_form_keeps_values(steps, unsigned):
    t = term("a", *steps, unsigned=unsigned)
    assert all(value(t, x) == value(KeyTerm("a", tuple(steps)), x) for x in VALUES if x >= 0 or not unsigned)
    assert depends(t, partition(t)) and depends(partition(t), t)


@settings(max_examples=150, deadline=None)
@given(st.frozensets(TERMS, max_size=3), st.frozensets(TERMS, max_size=3))
def test_reconcile_laws(p, q):
    both = reconcile(p, q)
    assert reconcile(p, ANY) == p
    if both:
        assert compatible(both, p) and compatible(both, q)


def test_named_cases():
    a = term("a")
    assert meet(term("t", Div(60)), term("t", Div(90))) == term("t", Div(180))
    assert reconcile(frozenset({term("t", Div(60)), a, term("b")}), frozenset({term("t", Div(90)), term("a", Mask(0xFFF0))})) == {term("t", Div(180)), term("a", Mask(0xFFF0))}
    assert term("t", Div(60), Div(2)) == term("t", Div(120))
    high, quotient, shift = (term("a", x, unsigned=True) for x in (Mask(-16), Div(16), Shift(4)))
    assert shift == quotient and refines(high, quotient) and refines(quotient, high)
    assert refines(quotient, term("a", Mask(0xFFF0), unsigned=True)) and not refines(term("a", Mask(0xFFF0), unsigned=True), quotient)
    assert not refines(term("a", Mask(-16)), term("a", Div(16))) and refines(term("a", Shift(4)), term("a", Mask(-16)))
    assert term("a", Offset(1)) != a and partition(term("a", Offset(1))) == a and term("a", Offset(1), Offset(-1)) == a
    assert refines(term("s", Prefix(8)), term("s", Prefix(3)))
    assert meet(term("ts", Trunc("week")), term("ts", Trunc("month"))) is None
    assert meet(term("s", Opaque("lower")), term("s", Opaque("upper"))) is None
    assert reconcile(frozenset({a}), frozenset({term("b")})) == NONE


def test_compatibility_fixtures():
    grouping = frozenset({term("t", Div(60)), term("src"), term("dst")})
    assert compatible(frozenset({term("t", Div(60), Div(2)), term("src", Mask(0xFFF0)), term("dst", Mask(0xFF00))}), grouping)
    assert not compatible(frozenset({term("t"), term("src"), term("dst")}), grouping)
    assert not compatible(frozenset({term("src"), term("dst"), term("sport"), term("dport")}), grouping)
    assert not compatible(NONE, grouping)
    assert all(compatible(s, grouping) for s in subsets(grouping))


@pytest.mark.parametrize("n", range(4))
def test_restrict_never_leaves_what_hardware_cannot(n):
    keys = frozenset({term("src"), term("dst", Div(4)), term("len", Mask(12))})
    cap = Capability(attrs=frozenset({"src", "len"}), max_terms=n)
    out = restrict(keys, cap)
    assert len(out) <= n and all(t.attr in {"src", "len"} for t in out)
    assert list(itertools.chain(subsets(out)))[-1:] == ([out] if out else [])
