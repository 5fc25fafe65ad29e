"""Users' aggregates over Arrow batches, in two steps.

A partition's rows are sorted by group and pass through once; each run of a group's rows becomes a state, and states
are merged as they come, so that a group of any size takes one state and one batch of memory. States meet by group,
are merged the same way, and give the value.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keysplit.ship import ship


@dataclass(frozen=True)
class ArrowAggregate:
    """``part``: a batch of the ``columns`` to a state; ``merge``: two states to one; ``finish``: a state to the value."""

    columns: tuple[str, ...]
    part: Callable[[pa.RecordBatch], bytes]
    merge: Callable[[bytes, bytes], bytes]
    finish: Callable[[bytes], object]
    kind: str  # the value's type


def _runs(batch: pa.RecordBatch, n_keys: int) -> Iterator[tuple[tuple, pa.RecordBatch]]:
    """Stretches of equal keys (the first columns) of a sorted batch."""
    new = np.zeros(batch.num_rows, bool)
    new[:1] = True
    for k in range(n_keys):
        codes = batch.column(k).dictionary_encode(null_encoding="encode").indices.to_numpy(zero_copy_only=False)
        new[1:] |= codes[1:] != codes[:-1]
    edge = [*np.flatnonzero(new).tolist(), batch.num_rows]
    for a, b in zip(edge[:-1], edge[1:], strict=True):
        yield tuple(batch.column(k)[a].as_py() for k in range(n_keys)), batch.slice(a, b - a)


def _states(n_keys: int, of_run: Callable[[pa.RecordBatch], bytes], merge: Callable[[bytes, bytes], bytes]):
    """The sorted batches of a partition to (key, state) pairs, one for each group."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, bytes]]:
        held: tuple[tuple, bytes] | None = None
        for batch in batches:
            for key, rows in _runs(batch, n_keys):
                state = of_run(rows)
                if held and held[0] == key:
                    held = key, merge(held[1], state)
                else:
                    if held:
                        yield held
                    held = key, state
        if held:
            yield held

    return run


def _rows(pairs: Iterator[tuple[tuple, object]], schema: pa.Schema, at_once: int = 4096) -> Iterator[pa.RecordBatch]:
    out: list[tuple] = []
    for key, value in pairs:
        out.append((*key, value))
        if len(out) == at_once:
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], f.type) for k, f in enumerate(schema)], schema=schema)
            out = []
    yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], f.type) for k, f in enumerate(schema)], schema=schema)


def aggregate(df: DataFrame, keys: dict[str, str], name: str, agg: ArrowAggregate, local: tuple[str, ...] = ()) -> DataFrame:
    """A column ``name`` of the aggregate's value for each group.

    local: columns whose partitions hold whole groups (a split's number): the first step gives the value at once.
    """
    from pyspark.sql.pandas.types import to_arrow_schema

    ship(df.sparkSession)
    named = df.select(*local, *[F.expr(e).alias(c) for c, e in keys.items()], *[F.col(c).alias(f"_in{k}") for k, c in enumerate(agg.columns)])
    by, n = [*local, *keys], len(local) + len(keys)
    types = [f"`{f.name}` {f.dataType.simpleString()}" for f in named.select(*by).schema]
    states, values = ", ".join([*types, "state binary"]), ", ".join([*types, f"`{name}` {agg.kind}"])
    empty = df.sparkSession.createDataFrame([], states), df.sparkSession.createDataFrame([], values)
    state_schema, value_schema = (to_arrow_schema(e.schema) for e in empty)
    columns = list(agg.columns)

    def of_rows(rows: pa.RecordBatch) -> bytes:
        return agg.part(pa.RecordBatch.from_arrays(rows.columns[n:], names=columns))

    def of_states(rows: pa.RecordBatch) -> bytes:
        out, *more = rows.column(n).to_pylist()
        for s in more:
            out = agg.merge(out, s)
        return out

    first = _states(n, of_rows, agg.merge)
    second = _states(n, of_states, agg.merge)
    in_order = lambda d: d.sortWithinPartitions(*by) if by else d
    sorted_rows = in_order(named)
    if local:
        return sorted_rows.mapInArrow(lambda b: _rows(((k, agg.finish(s)) for k, s in first(b)), value_schema), values)
    parts = sorted_rows.mapInArrow(lambda b: _rows(first(b), state_schema), states)
    dealt = in_order(parts.repartition(*[F.col(c) for c in by]) if by else parts.coalesce(1))
    return dealt.mapInArrow(lambda b: _rows(((k, agg.finish(s)) for k, s in second(b)), value_schema), values)
