"""Query nodes and query sets. Expressions are Spark SQL text over the columns of a node's inputs."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(eq=False)
class Node:
    name: str

    @property
    def children(self) -> tuple[Node, ...]:
        return ()


@dataclass(eq=False)
class Source(Node):
    """A split stream; ``temporal`` attributes grow with arrival and are no keys unless asked for.

    ``unsigned`` attributes are integers that are never negative. A ``static`` source is a dimension table: it is
    not split, every partition has all of it, and it may only be the right side of joins.
    """

    columns: tuple[str, ...] = ()
    temporal: frozenset[str] = frozenset()
    width: int = 0
    unsigned: frozenset[str] = frozenset()
    static: bool = False


@dataclass(eq=False)
class Select(Node):
    child: Node = None
    columns: dict[str, str] = field(default_factory=dict)
    where: str | None = None

    @property
    def children(self):
        return (self.child,)


@dataclass(eq=False)
class Generate(Node):
    """Several rows for each of the child's: its ``columns``, and what the generator ``expr`` gives as ``made``."""

    child: Node = None
    columns: dict[str, str] = field(default_factory=dict)
    expr: str = ""
    made: str = "made"

    @property
    def children(self):
        return (self.child,)


@dataclass(eq=False)
class Aggregate(Node):
    """``aggs``: output name to (function, argument); see ``operators.decompose`` for the functions."""

    child: Node = None
    keys: dict[str, str] = field(default_factory=dict)
    aggs: dict[str, tuple[str, str]] = field(default_factory=dict)
    where: str | None = None
    having: str | None = None
    sets: tuple[tuple[str, ...], ...] | None = None

    @property
    def children(self):
        return (self.child,)


@dataclass(eq=False)
class Join(Node):
    """``on``: pairs (left expression, right expression); ``columns`` over aliases ``l`` and ``r``."""

    left: Node = None
    right: Node = None
    on: tuple[tuple[str, str], ...] = ()
    how: str = "inner"
    residual: str | None = None
    columns: dict[str, str] = field(default_factory=dict)

    @property
    def children(self):
        return (self.left, self.right)


@dataclass(eq=False)
class Union(Node):
    parts: tuple[Node, ...] = ()

    @property
    def children(self):
        return self.parts


@dataclass(eq=False)
class SetOp(Node):
    kind: str = "intersect"
    left: Node = None
    right: Node = None

    @property
    def children(self):
        return (self.left, self.right)


@dataclass(eq=False)
class Windowed(Node):
    """``columns``: output name to a window function's SQL without its OVER clause."""

    child: Node = None
    partition: tuple[str, ...] = ()
    order: tuple[str, ...] = ()
    columns: dict[str, str] = field(default_factory=dict)

    @property
    def children(self):
        return (self.child,)


@dataclass(eq=False)
class TopK(Node):
    child: Node = None
    order: tuple[str, ...] = ()
    k: int = 10

    @property
    def children(self):
        return (self.child,)


@dataclass(eq=False)
class Opaque(Node):
    """An operator of which only its keys, if any, are known."""

    child: Node = None
    keys: frozenset | None = None
    deterministic: bool = True

    @property
    def children(self):
        return (self.child,)


class QuerySet:
    """Named roots over shared nodes, children before parents."""

    def __init__(self, *roots: Node):
        self.roots = roots
        self.nodes: list[Node] = []
        seen: set[int] = set()

        def visit(n: Node) -> None:
            if id(n) not in seen:
                seen.add(id(n))
                for c in n.children:
                    visit(c)
                self.nodes.append(n)

        for r in roots:
            visit(r)
        self.by_name = {n.name: n for n in self.nodes}

    def __getitem__(self, name: str) -> Node:
        return self.by_name[name]

    @property
    def queries(self) -> list[Node]:
        return [n for n in self.nodes if not isinstance(n, Source)]

    def consumers(self, node: Node) -> list[Node]:
        return [n for n in self.nodes if node in n.children]

    def leaves(self) -> list[Node]:
        """Queries that read the stream itself (through selections and unions, too)."""
        return [n for n in self.queries if all(isinstance(c, Source) for c in n.children)]

    def dimensions(self) -> set[str]:
        return {n.name for n in self.nodes if isinstance(n, Source) and n.static}
