"""Which key sets suit a query: lineage of columns back to the stream, and the rules by kind of node."""

from __future__ import annotations

from pyspark.sql import SparkSession

from keysplit.functions.terms import KeyTerm, parse, partition, term

from .nodes import Aggregate, Generate, Join, Node, Opaque, QuerySet, Select, SetOp, Source, TopK, Union, Windowed
from .reconcile import ANY, NONE, compatible, pruned, reconcile

Lineage = dict[str, KeyTerm | None]


class Inference:
    """Lineage and keys of the nodes of a query set, each worked out once."""

    def __init__(self, spark: SparkSession, qs: QuerySet, keep_temporal: bool = False, per_stream: bool = False):
        self.spark, self.qs, self.keep_temporal, self.per_stream = spark, qs, keep_temporal, per_stream
        self.temporal = frozenset().union(*(n.temporal for n in qs.nodes if isinstance(n, Source)))
        self._lineage: dict[int, Lineage] = {}

    def lineage(self, n: Node) -> Lineage:
        """Each output column's term over the stream, or None where it has none."""
        if id(n) not in self._lineage:
            self._lineage[id(n)] = self._traced(n)
        return self._lineage[id(n)]

    def _term(self, text: str, of: Lineage) -> KeyTerm | None:
        return parse(self.spark, text, of)

    def _traced(self, n: Node) -> Lineage:
        if isinstance(n, Source):
            return dict.fromkeys(n.columns) if n.static else {c: term(c, unsigned=c in n.unsigned) for c in n.columns}
        if isinstance(n, Select):
            below = self.lineage(n.child)
            return {c: self._term(e, below) for c, e in n.columns.items()} if n.columns else below
        if isinstance(n, Generate):
            below = self.lineage(n.child)
            return {c: self._term(e, below) for c, e in n.columns.items()} | {n.made: None}
        if isinstance(n, Aggregate):
            below = self.lineage(n.child)
            return {c: self._term(e, below) if n.sets is None else None for c, e in n.keys.items()} | dict.fromkeys(n.aggs)
        if isinstance(n, Join):
            left, right = self.lineage(n.left), self.lineage(n.right)
            # the side that may be padded with nulls is not traceable any more
            both = {f"l.{c}": t if n.how in {"inner", "left", "semi", "anti"} else None for c, t in left.items()}
            both |= {f"r.{c}": t if n.how in {"inner", "right"} else None for c, t in right.items()}
            return {c: both.get(e.strip(), None) if e.strip()[1:2] == "." else self._coalesced(e, left, right) for c, e in n.columns.items()}
        if isinstance(n, Union):
            parts = [self.lineage(c) for c in n.parts]
            return {c: t if all(p.get(c) == t for p in parts) else None for c, t in parts[0].items()}
        if isinstance(n, SetOp):
            left, right = self.lineage(n.left), self.lineage(n.right)
            return {c: t if right.get(c) == t else None for c, t in left.items()}
        if isinstance(n, Windowed):
            return self.lineage(n.child) | dict.fromkeys(n.columns)
        if isinstance(n, TopK):
            return self.lineage(n.child)
        return {c: None for c in self.lineage(n.children[0])} if n.children else {}

    def _coalesced(self, text: str, left: Lineage, right: Lineage) -> KeyTerm | None:
        """coalesce(l.x, r.x) of one term on both sides keeps it, also under outer joins."""
        inner = text.replace(" ", "")
        if inner.startswith("coalesce(l.") and inner.endswith(")") and ",r." in inner:
            a, b = inner[len("coalesce(l.") : -1].split(",r.")
            if left.get(a) is not None and left.get(a) == right.get(b):
                return left[a]
        return None

    def _usable(self, terms: set[KeyTerm | None]) -> frozenset[KeyTerm]:
        found = {partition(t) for t in terms if t is not None and (self.keep_temporal or t.attr not in self.temporal)}
        return pruned(found) or NONE

    def keys(self, n: Node) -> frozenset[KeyTerm]:
        """The finest key set that suits the node: ANY if it has no wish, NONE if nothing suits."""
        if isinstance(n, (Source, Select, Generate, Union)):
            return ANY
        if isinstance(n, Aggregate):
            below = self.lineage(n.child)
            if n.sets is None:
                return self._usable({self._term(e, below) for e in n.keys.values()})
            out = ANY
            for names in n.sets:
                out = reconcile(out, self._usable({self._term(n.keys[c], below) for c in names}))
            return out
        if isinstance(n, Join) and isinstance(n.right, Source) and n.right.static:
            # each partition has the whole dimension; its unmatched rows would come once a partition
            return ANY if n.how in {"inner", "left", "semi", "anti"} else NONE
        if isinstance(n, Join):
            left, right = self.lineage(n.left), self.lineage(n.right)
            pairs = [(self._term(a, left), self._term(b, right)) for a, b in n.on]
            if self.per_stream:
                return self._usable({a for a, b in pairs if a is not None and b is not None})
            # partners must have one value of the term: src on one side and src + 1 on the other lie apart
            return self._usable({a for a, b in pairs if a is not None and a == b})
        if isinstance(n, SetOp):
            left, right = self.lineage(n.left), self.lineage(n.right)
            return self._usable({t for c, t in left.items() if right.get(c) == t})
        if isinstance(n, Windowed):
            below = self.lineage(n.child)
            return self._usable({self._term(e, below) for e in n.partition})
        if isinstance(n, Opaque) and n.keys is not None and n.deterministic:
            return n.keys
        return NONE

    def all_keys(self) -> dict[str, frozenset[KeyTerm]]:
        return {n.name: self.keys(n) for n in self.qs.queries}

    def localised(self, split: frozenset[KeyTerm], force_central: tuple[str, ...] = ()) -> dict[str, bool]:
        """Nodes that can run whole inside a partition: the split suits them and all below them do so too."""
        out: dict[str, bool] = {}
        for n in self.qs.nodes:
            out[n.name] = isinstance(n, Source) or (n.name not in force_central and bool(split) and compatible(split, self.keys(n)) and all(out[c.name] for c in n.children))
        return out
