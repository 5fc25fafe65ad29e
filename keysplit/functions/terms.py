"""Key terms: scalar expressions of one source attribute, seen as partitions of its domain.

A term refines another if the other is a function of it. ``meet`` gives the finest term that is a function
of both, where the families below allow it; ``None`` (drop the term) is always sound, as any subset of a
compatible key set stays compatible.

A term stands for a value, so two sides of a join meet only if their terms are the same, offsets included;
``partition`` leaves out what only moves values and is what a split is made on. Quotients truncate towards
zero, shifts and masks round down: they are told apart unless the attribute is ``unsigned`` (addresses,
ports, lengths), where they coincide.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

#: fixed values: each unit of time with the units it rounds into
COARSER = {"minute": ("hour", "day", "week", "month", "quarter", "year"), "hour": ("day", "week", "month", "quarter", "year"), "day": ("week", "month", "quarter", "year"), "week": (), "month": ("quarter", "year"), "quarter": ("year",), "year": ()}


_SIGNS = {"div": "div", "mask": "&", "mod": "%", "rem": "%%", "shift": ">>", "offset": "+"}


@dataclass(frozen=True)
class Step:
    kind: str
    arg: object = None

    def __str__(self) -> str:
        return f"{self.kind}({self.arg})" if self.arg is not None else self.kind


def Div(p: int) -> Step:
    return Step("div", int(p))


def Mask(m: int) -> Step:
    return Step("mask", int(m))


def Shift(k: int) -> Step:
    return Step("shift", int(k))


def Mod(p: int) -> Step:
    """The remainder that is never negative."""
    return Step("mod", int(p))


def Rem(p: int) -> Step:
    """The remainder with the sign of its dividend."""
    return Step("rem", int(p))


def Offset(c: int) -> Step:
    return Step("offset", int(c))


def Prefix(n: int) -> Step:
    return Step("prefix", int(n))


def Trunc(unit: str) -> Step:
    return Step("trunc", unit.lower())


def Opaque(name: str, *args: object) -> Step:
    return Step("opaque", (name, *args) if args else name)


@dataclass(frozen=True)
class KeyTerm:
    attr: str
    steps: tuple[Step, ...] = ()
    #: the attribute is an integer that is never negative
    unsigned: bool = field(default=False, compare=False)

    def __lt__(self, other: KeyTerm) -> bool:
        return (self.attr, str(self)) < (other.attr, str(other))

    def __str__(self) -> str:
        out = self.attr
        for s in self.steps:
            if s.kind in _SIGNS:
                out = f"{out} {_SIGNS[s.kind]} {s.arg}"
            elif s.kind in {"prefix", "trunc"}:
                out = f"{s.kind}({out}, {s.arg})"
            else:
                name, *args = (s.arg,) if isinstance(s.arg, str) else s.arg
                out = f"{name}({', '.join([out, *map(str, args)])})"
            out = f"({out})" if s is not self.steps[-1] and s.kind in _SIGNS else out
        return out

    def then(self, *more: Step) -> KeyTerm:
        return term(self.attr, *self.steps, *more, unsigned=self.unsigned)


def term(attr: str, *steps: Step, unsigned: bool = False) -> KeyTerm:
    """In canonical form: neighbours of one family are merged, steps without effect are dropped; values stay as they are."""
    out: list[Step] = []
    for s in steps:
        last = out[-1] if out else None
        if unsigned and not out and s.kind in {"shift", "rem"}:
            s = Div(1 << s.arg) if s.kind == "shift" else Mod(s.arg)
        if last and last.kind == s.kind == "div":
            out[-1] = Div(last.arg * s.arg)
        elif last and last.kind == s.kind and s.kind in {"shift", "offset"}:
            out[-1] = Step(s.kind, last.arg + s.arg)
        elif last and last.kind == s.kind == "mask":
            out[-1] = Mask(last.arg & s.arg)
        elif last and last.kind == s.kind == "prefix":
            out[-1] = Prefix(min(last.arg, s.arg))
        elif last and last.kind == s.kind == "trunc" and (s.arg == last.arg or s.arg in COARSER[last.arg]):
            out[-1] = s
        elif last and last.kind == s.kind and s.kind in {"mod", "rem"} and last.arg % s.arg == 0:
            out[-1] = s
        elif (s.kind, s.arg) in {("div", 1), ("offset", 0), ("shift", 0), ("mask", -1)}:
            continue
        else:
            out.append(s)
        if out[-1] == Offset(0):
            out.pop()
    return KeyTerm(attr, tuple(out), unsigned)


def partition(t: KeyTerm) -> KeyTerm:
    """The term without a last offset: it moves values and keeps apart what was apart."""
    steps = t.steps
    while steps and steps[-1].kind == "offset":
        steps = steps[:-1]
    return KeyTerm(t.attr, steps, t.unsigned)


def _mask_of(t: KeyTerm) -> int | None:
    """The bits that a one-step term keeps apart, if it is a mask, a shift or, unsigned, a quotient by a power of two."""
    if len(t.steps) != 1:
        return None
    kind, arg = t.steps[0].kind, t.steps[0].arg
    if kind == "shift":
        return -(1 << arg)
    if kind == "div" and t.unsigned and arg > 0 and arg & (arg - 1) == 0:
        return -arg
    return arg if kind == "mask" else None


def _family(f: KeyTerm, g: KeyTerm) -> tuple[str, object, object] | None:
    if len(f.steps) != 1 or len(g.steps) != 1:
        return None
    (a,), (b,) = f.steps, g.steps
    if a.kind == b.kind and a.kind != "shift":
        return a.kind, a.arg, b.arg
    if {a.kind, b.kind} == {"mod", "rem"}:
        return a.kind + b.kind, a.arg, b.arg
    x, y = _mask_of(f), _mask_of(g)
    return ("mask", x, y) if x is not None and y is not None else None


def refines(f: KeyTerm, g: KeyTerm) -> bool:
    """Does f keep apart whatever g keeps apart, so that g's groups are unions of f's?"""
    f, g = partition(f), partition(g)
    if f.attr != g.attr:
        return False
    if g.steps[: len(f.steps)] == f.steps:  # equal, identity, or the rest of g's steps applied to f
        return True
    if same := _family(f, g):
        kind, a, b = same
        if kind == "modrem":  # the sign is lost
            return False
        return {"div": lambda: b % a == 0, "mask": lambda: a & b == b, "mod": lambda: a % b == 0, "rem": lambda: a % b == 0, "remmod": lambda: a % b == 0, "prefix": lambda: b <= a, "trunc": lambda: b in COARSER[a]}.get(kind, lambda: False)()
    return False


def meet(f: KeyTerm, g: KeyTerm, depth: str = "full") -> KeyTerm | None:
    """The finest known term that is a function of both; ``simple`` knows equality, identity, quotients and masks."""
    if f.attr != g.attr:
        return None
    f, g = partition(f), partition(g)
    if depth == "simple" and not (f == g or not f.steps or not g.steps or (_family(f, g) or ("",))[0] in {"div", "mask"}):
        return None
    if refines(f, g):
        return g
    if refines(g, f):
        return f
    if same := _family(f, g):
        kind, a, b = same
        made = None
        if kind == "div":
            made = Div(math.lcm(a, b))
        elif kind == "mask":
            made = Mask(a & b) if a & b else None
        elif kind in {"mod", "modrem", "remmod"}:
            made = Mod(math.gcd(a, b)) if math.gcd(a, b) > 1 else None
        elif kind == "rem":
            made = Rem(math.gcd(a, b)) if math.gcd(a, b) > 1 else None
        elif kind == "trunc":
            both = [u for u in COARSER[a] if u in COARSER[b]]
            made = Trunc(both[0]) if both else None
        return made and KeyTerm(f.attr, (made,), f.unsigned)
    return None


def to_column(t: KeyTerm) -> Column:
    col = F.col(t.attr)
    for s in t.steps:
        if s.kind == "div":
            col = F.call_function("div", col, F.lit(s.arg).cast("long"))
        elif s.kind == "mask":
            col = col.bitwiseAND(F.lit(s.arg).cast("long"))
        elif s.kind == "shift":
            col = F.shiftright(col, s.arg)
        elif s.kind == "mod":
            col = F.pmod(col, F.lit(s.arg))
        elif s.kind == "rem":
            col = col % F.lit(s.arg)
        elif s.kind == "offset":
            col = col + F.lit(s.arg)
        elif s.kind == "prefix":
            col = F.substring(col, 1, s.arg)
        elif s.kind == "trunc":
            col = F.date_trunc(s.arg, col)
        else:
            name, *args = (s.arg,) if isinstance(s.arg, str) else s.arg
            col = F.call_function(name, col, *[F.lit(a) for a in args])
    return col


# -- from Catalyst expressions


#: fixed values: functions that give several rows, or not the same value each time
NOT_SCALAR = frozenset("explode explode_outer posexplode posexplode_outer inline inline_outer stack json_tuple variant_explode rand randn random randstr uniform uuid shuffle monotonically_increasing_id spark_partition_id input_file_name current_timestamp current_date localtimestamp now".split())


def from_catalyst(e: object, lineage: dict[str, KeyTerm | None] | None = None) -> KeyTerm | None:
    """The term of a parsed or resolved Catalyst expression, or None: not one attribute, or not deterministic.

    lineage: what the names (or expression ids) of a query's inputs stand for; without it names are attributes.
    """
    kind = e.getClass().getSimpleName()
    kids = [e.children().apply(k) for k in range(e.children().size())]
    inner = lambda k=0: from_catalyst(kids[k], lineage)
    number = lambda k: _literal(kids[k]) if k < len(kids) else None
    if kind == "UnresolvedAttribute":
        name = e.nameParts().last()
        return term(name) if lineage is None else lineage.get(name)
    if kind == "AttributeReference":
        return term(e.name()) if lineage is None else lineage.get(str(e.exprId().id()))
    if kind in {"Alias", "Cast", "UnresolvedAlias", "KnownNotNull"}:
        t = inner()
        return t if kind != "Cast" or t is None or _widens(e) else t.then(Opaque("cast", e.dataType().simpleString()))
    step = None
    if kind in {"IntegralDivide", "BitwiseAnd", "ShiftRight", "Remainder", "Pmod", "Add", "Subtract"} and isinstance(n := number(1), int):
        step = {"IntegralDivide": Div, "BitwiseAnd": Mask, "ShiftRight": Shift, "Remainder": Rem, "Pmod": Mod, "Add": Offset, "Subtract": lambda c: Offset(-c)}[kind](n)
    elif kind in {"Left", "Substring"} and isinstance(n := number(len(kids) - 1), int) and (kind == "Left" or number(1) == 1):
        step = Prefix(n)
    elif kind == "TruncTimestamp" and isinstance(u := number(0), str):
        t = inner(1)
        return t and (t.then(Trunc(u)) if u.lower() in COARSER else t.then(Opaque("date_trunc", u)))
    elif kind == "UnresolvedFunction":
        name = e.nameParts().last().lower()
        values = [_literal(k) for k in kids]
        if name in {"left", "substring", "substr"} and isinstance(values[-1], int) and (len(values) == 2 or values[1] == 1):
            step = Prefix(values[-1])
        elif name == "date_trunc":
            t = inner(1)
            return t and (t.then(Trunc(values[0])) if values[0].lower() in COARSER else t.then(Opaque(name, values[0])))
        elif name in {"div", "shiftright", "pmod", "mod"} and isinstance(values[1], int):
            step = {"div": Div, "shiftright": Shift, "pmod": Mod, "mod": Rem}[name](values[1])
        elif name in NOT_SCALAR:
            return None
        elif kids and all(v is not None for v in values[1:]):
            step = Opaque(name, *values[1:])
    elif kids and e.deterministic() and kind not in {"AggregateExpression", "WindowExpression"} and all(_literal(k) is not None for k in kids[1:]):
        step = Opaque(kind.lower(), *[_literal(k) for k in kids[1:]])
    if step is None:
        return None
    t = inner()
    return t and t.then(step)


_WIDTH = {"tinyint": 1, "smallint": 2, "int": 4, "bigint": 8}


def _widens(cast: object) -> bool:
    """A cast between integers that changes no value (not known of a parsed expression, whose types are open)."""
    child = cast.child()
    if not child.resolved():
        return False
    a, b = (_WIDTH.get(x.dataType().simpleString(), 0) for x in (child, cast))
    return 0 < a <= b


def _literal(e: object) -> object | None:
    if e.getClass().getSimpleName() == "Cast":
        return _literal(e.child())
    if e.getClass().getSimpleName() != "Literal":
        return None
    v = e.value()
    return v if isinstance(v, (int, float, bool)) or v is None else str(v)


def parse(spark: SparkSession, text: str, lineage: dict[str, KeyTerm | None] | None = None) -> KeyTerm | None:
    """The term of a SQL expression, read by Spark's own parser."""
    return from_catalyst(spark._jsparkSession.sessionState().sqlParser().parseExpression(text), lineage)
