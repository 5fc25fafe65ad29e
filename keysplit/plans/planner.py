"""Distributed plans: from the form that ships everything to the root, rewritten bottom-up by rules.

A plan says of every query where it runs and what crosses the network. Each rule has a test that gives a
reason, and a rewrite. ``Explained`` rows are what ``plan_trace`` shows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from keysplit.operators.decompose import decomposable

from .infer import Inference
from .nodes import Aggregate, Join, Node, QuerySet, Source, TopK
from .reconcile import compatible, is_any

LOCAL, CENTRAL, SUBSUPER, TOP_TWO = "partition", "root", "partials", "local top-k"


@dataclass
class Plan:
    qs: QuerySet
    split: frozenset
    partials: str  # off, partition or host
    place: dict[str, str] = field(default_factory=dict)
    reasons: list[tuple[str, str, str]] = field(default_factory=list)

    def is_local(self, n: Node) -> bool:
        return isinstance(n, Source) or self.place[n.name] == LOCAL


def agnostic(qs: QuerySet) -> Plan:
    """All partitions merged before anything runs: right under any split."""
    return Plan(qs, frozenset(), "off", {n.name: CENTRAL for n in qs.queries})


def optimise(inference: Inference, split: frozenset, partials: str = "off", force_central: tuple[str, ...] = (), clone_shared_merge: bool = True) -> Plan:
    """Pushes each query below the merge where its rule allows; the rest is split in two or stays at the root.

    clone_shared_merge: a stream read by several queries gets a merge for each (nothing is computed twice, as
    the partitions are shared); otherwise a merge with several readers is left alone.
    """
    qs = inference.qs
    plan = Plan(qs, split, partials)
    for n in qs.queries:
        ok, why = _eligible(n, plan, inference, force_central, clone_shared_merge)
        if ok:
            plan.place[n.name] = LOCAL
        elif partials != "off" and isinstance(n, Aggregate) and n.sets is None and all(plan.is_local(c) for c in n.children) and decomposable(n.aggs):
            plan.place[n.name] = SUBSUPER
            why += f"; partials per {partials}"
        elif partials != "off" and isinstance(n, TopK) and all(plan.is_local(c) for c in n.children):
            plan.place[n.name] = TOP_TWO
            why += "; top rows per partition first"
        else:
            plan.place[n.name] = CENTRAL
        plan.reasons.append((n.name, plan.place[n.name], why))
    return plan


def _eligible(n: Node, plan: Plan, inference: Inference, force_central: tuple[str, ...], clone: bool) -> tuple[bool, str]:
    if n.name in force_central:
        return False, "kept at the root"
    if not all(plan.is_local(c) for c in n.children):
        return False, "reads what is merged already"
    if not clone and any(len({id(r) for r in plan.qs.consumers(c)}) > 1 for c in n.children):
        return False, "its merge has other readers"
    wanted = inference.keys(n)
    if is_any(wanted):
        return True, "suits any split"
    if not plan.split:
        return False, "the split follows no key"
    if compatible(plan.split, wanted):
        return True, "suits the split" if not isinstance(n, Join) else "both sides suit the split"
    return False, "the split cuts through its groups" if wanted else "no key set suits it"
