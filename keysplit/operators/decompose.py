"""Aggregates taken apart: what partitions compute, and how the root finishes it.

``sub`` columns are made per partition, ``merge`` combines them (also host by host, in between), ``finish``
gives the value. Functions without an entry stay central. Distinct counts and sets have no partial column: their
value becomes a key of the partials.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


VALUE = "_value"


@dataclass(frozen=True)
class Split:
    sub: Callable[[str], dict[str, Column]]
    merge: Callable[[str], Column] | dict[str, Callable[[str], Column]]
    finish: Callable[[dict[str, Column]], Column]


def _one(fn: Callable[[str], Column], merge: Callable[[str], Column]) -> Split:
    return Split(lambda x: {"v": fn(x)}, {"v": merge}, lambda p: p["v"])


def _merged(parts: Column, *pairs: tuple[str, str, str]) -> Column:
    """Partials (n, means, central sums) put together one after the other; there are no more than partitions.

    pairs: (central sum, mean, mean) of each central sum. Differences of means are small where sums of squares
    would cancel.
    """
    fields = sorted({f for p in pairs for f in p})

    def put(a: Column, b: Column) -> Column:
        n = a["n"] + b["n"]
        share = F.when(n > 0, b["n"] / n).otherwise(0.0)
        made = {q: a[q] + b[q] + (b[x] - a[x]) * (b[y] - a[y]) * a["n"] * share for q, x, y in pairs}
        made |= {x: a[x] + (b[x] - a[x]) * share for p in pairs for x in p[1:]}
        return F.struct(n.alias("n"), *[made[f].alias(f) for f in fields])

    return F.aggregate(F.collect_list(parts), F.struct(F.lit(0.0).alias("n"), *[F.lit(0.0).alias(f) for f in fields]), put)


def _moment_part(n: Column, **fields: Column) -> Column:
    return F.struct(n.cast("double").alias("n"), *[F.coalesce(fields[f].cast("double"), F.lit(0.0)).alias(f) for f in sorted(fields)])


def _moments(finish: Callable[[Column, Column], Column]) -> Split:
    x = lambda e: F.expr(e).cast("double")
    return Split(
        lambda e: {"v": _moment_part(F.count(F.expr(e)), m=F.avg(x(e)), q=F.var_pop(x(e)) * F.count(F.expr(e)))},
        {"v": lambda c: _merged(F.col(c), ("q", "m", "m"))},
        lambda p: finish(F.when(p["v"]["n"] > 0, p["v"]["n"]), p["v"]["q"]),
    )


def _covariance() -> Split:
    def sub(e: str) -> dict[str, Column]:
        x, y = (_pair(e, k).cast("double") for k in (0, 1))
        both = x.isNotNull() & y.isNotNull()
        n = F.count(F.when(both, 1))
        return {"v": _moment_part(n, x=F.avg(F.when(both, x)), y=F.avg(F.when(both, y)), q=F.covar_pop(x, y) * n)}

    return Split(sub, {"v": lambda c: _merged(F.col(c), ("q", "x", "y"))}, lambda p: p["v"]["q"] / F.when(p["v"]["n"] > 0, p["v"]["n"]))


def _pair(e: str, k: int) -> Column:
    return F.expr(e.split("|")[k])


_REGISTRY: dict[str, Split] = {
    "count": Split(lambda e: {"v": F.count(F.lit(1)) if e in {"*", ""} else F.count(F.expr(e))}, {"v": F.sum}, lambda p: F.coalesce(p["v"], F.lit(0))),
    "sum": _one(lambda e: F.sum(F.expr(e)), F.sum),
    "min": _one(lambda e: F.min(F.expr(e)), F.min),
    "max": _one(lambda e: F.max(F.expr(e)), F.max),
    "avg": Split(lambda e: {"s": F.sum(F.expr(e)), "n": F.count(F.expr(e))}, {"s": F.sum, "n": F.sum}, lambda p: p["s"].cast("double") / p["n"]),
    "bit_or": _one(lambda e: F.bit_or(F.expr(e)), F.bit_or),
    "bit_and": _one(lambda e: F.bit_and(F.expr(e)), F.bit_and),
    "bit_xor": _one(lambda e: F.bit_xor(F.expr(e)), F.bit_xor),
    "bool_and": _one(lambda e: F.bool_and(F.expr(e)), F.bool_and),
    "bool_or": _one(lambda e: F.bool_or(F.expr(e)), F.bool_or),
    "var_pop": _moments(lambda n, q: q / n),
    "stddev_pop": _moments(lambda n, q: F.sqrt(q / n)),
    "covar_pop": _covariance(),
    "count_distinct": Split(lambda e: {}, {}, lambda p: F.count_distinct(F.col(VALUE))),
    "collect_set": Split(lambda e: {}, {}, lambda p: F.array_sort(F.collect_set(F.col(VALUE)))),
    "approx_distinct": Split(lambda e: {"v": F.hll_sketch_agg(F.expr(e))}, {"v": F.hll_union_agg}, lambda p: F.hll_sketch_estimate(p["v"])),
    "approx_median": Split(lambda e: {"v": F.call_function("kll_sketch_agg_bigint", F.expr(e).cast("long"))}, {"v": lambda c: F.call_function("kll_merge_agg_bigint", F.col(c))}, lambda p: F.call_function("kll_sketch_get_quantile_bigint", p["v"], F.lit(0.5))),
    "min_by": Split(lambda e: {"v": F.min(F.struct(_pair(e, 1).alias("o"), _pair(e, 0).alias("x")))}, {"v": F.min}, lambda p: p["v"]["x"]),
    "max_by": Split(lambda e: {"v": F.max(F.struct(_pair(e, 1).alias("o"), _pair(e, 0).alias("x")))}, {"v": F.max}, lambda p: p["v"]["x"]),
    "collect_list": Split(lambda e: {"v": F.collect_list(F.expr(e))}, {"v": lambda c: F.flatten(F.collect_list(c))}, lambda p: F.array_sort(p["v"])),
}
#: central only: no partial form of bounded size
WHOLE: dict[str, Callable[[str], Column]] = {"median": lambda e: F.median(F.expr(e)), "mode": lambda e: F.mode(F.expr(e))}


#: what tells values apart, in one step
DISTINCT: dict[str, Callable[[Column], Column]] = {"count_distinct": F.count_distinct, "collect_set": lambda x: F.array_sort(F.collect_set(x))}
#: in one step these are Spark's own
WHOLE_MOMENTS: dict[str, Callable[[str], Column]] = {"var_pop": lambda e: F.var_pop(F.expr(e)), "stddev_pop": lambda e: F.stddev_pop(F.expr(e)), "covar_pop": lambda e: F.covar_pop(_pair(e, 0), _pair(e, 1))}


def register(name: str, sub: Callable[[str], dict[str, Column]], merge: dict[str, Callable[[str], Column]], finish: Callable[[dict[str, Column]], Column]) -> None:
    """A user's own aggregate, as columns made per partition, their merging, and the value."""
    _REGISTRY[name] = Split(sub, merge, finish)


def regrouped(aggs: dict[str, tuple[str, str]]) -> str | None:
    """The value whose distinct ones are wanted: it becomes a key of the partials, so that no set outgrows a row."""
    return next((arg for fn, arg in aggs.values() if fn in DISTINCT), None)


def decomposable(aggs: dict[str, tuple[str, str]]) -> bool:
    """All have partials, and no two different values are to be told apart."""
    return all(fn in _REGISTRY for fn, _ in aggs.values()) and len({arg for fn, arg in aggs.values() if fn in DISTINCT}) < 2


def direct(aggs: dict[str, tuple[str, str]]) -> list[Column]:
    """The aggregates in one step."""
    out = []
    for name, (fn, arg) in aggs.items():
        if fn in WHOLE:
            out.append(WHOLE[fn](arg).alias(name))
        elif fn in DISTINCT:
            out.append(DISTINCT[fn](F.expr(arg)).alias(name))
        elif fn in WHOLE_MOMENTS:
            out.append(WHOLE_MOMENTS[fn](arg).alias(name))
        else:
            s = _REGISTRY[fn]
            out.append(s.finish(s.sub(arg)).alias(name))
    return out


def sub(aggs: dict[str, tuple[str, str]]) -> list[Column]:
    return [c.alias(f"{name}__{k}") for name, (fn, arg) in aggs.items() for k, c in _REGISTRY[fn].sub(arg).items()]


def combine(aggs: dict[str, tuple[str, str]]) -> list[Column]:
    """Partials to partials."""
    return [m(f"{name}__{k}").alias(f"{name}__{k}") for name, (fn, _) in aggs.items() for k, m in _REGISTRY[fn].merge.items()]


def final(aggs: dict[str, tuple[str, str]]) -> list[Column]:
    """Partials to values."""
    return [_REGISTRY[fn].finish({k: m(f"{name}__{k}") for k, m in _REGISTRY[fn].merge.items()}).alias(name) for name, (fn, _) in aggs.items()]
