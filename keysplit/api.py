"""A front for users: a set of queries over one stream, what to split it on, and running it so.

    advisor = Advisor(spark, QuerySet(...), {"pkt": frame})
    advisor.recommend().keys; advisor.explain(); advisor.run(); advisor.audit("peak")
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .functions.splitter import Capability, parts, shown
from .operators.audit import audit
from .operators.engine import Config, Engine, Run, split_by
from .plans import search
from .plans.cost import CostModel, NodeStats, collect_stats
from .plans.infer import Inference
from .plans.nodes import QuerySet
from .plans.planner import optimise
from .ship import ship


class Advisor:
    def __init__(self, spark: SparkSession, queries: QuerySet, sources: dict[str, DataFrame], hosts: int = 4, per_host: int | None = None, seq: str = "seq", capability: Capability | None = None):
        ship(spark)
        self.capability = capability
        self.engine = Engine(Inference(spark, queries), sources, hosts, per_host, seq)
        self.engine.m = parts(self.engine.m, capability)
        self._stats: dict[str, NodeStats] | None = None

    def analyze(self) -> dict[str, str]:
        """The finest key set that suits each query."""
        return {n: shown(k) for n, k in self.engine.inference.all_keys().items()}

    def stats(self, sample: float | None = None, approx: bool = False) -> dict[str, NodeStats]:
        if self._stats is None or sample or approx:
            self._stats = collect_stats(self.engine, sample, approx)
        return self._stats

    def recommend(self, rate: float | None = None, capability: Capability | None = None, objective: str = "max_intake") -> search.Recommendation:
        return search.levelwise(CostModel(self.engine.inference, self.stats(), rate, objective, partitions=self.engine.m), capability=capability or self.capability)

    def explain(self, keys: frozenset | None = None, partials: str = "partition") -> list[tuple[str, str, str]]:
        """Where each query runs under a split, and why."""
        return optimise(self.engine.inference, self.recommend().keys if keys is None else keys, partials).reasons

    def run(self, config: Config | None = None) -> Run:
        return self.engine.run(config or split_by("recommended", self.recommend().keys, "partition"))

    def audit(self, query: str, keys: frozenset | None = None) -> DataFrame:
        source = next(iter(self.engine.sources.values()))
        return audit(self.engine.qs, source, query, self.recommend().keys if keys is None else keys, self.engine.m)
