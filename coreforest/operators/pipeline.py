"""From a bare graph to the best k-core, phase by phase."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame

from coreforest.operators import coreness, forest, profile, search
from coreforest.operators.cost import PhaseTimer
from coreforest.plans.durable import stored


class Solved:
    """A graph's edges, coreness, forest and profile, each made and stored once, when it is first asked for."""

    def __init__(self, edges: DataFrame, vertices: DataFrame | None = None, builder: str | None = None):
        self.timer = PhaseTimer()
        self._given, self._vertices, self._builder = edges, vertices, builder

    @cached_property
    def edges(self) -> DataFrame:
        return stored(self._given, "edges")

    @cached_property
    def cores(self) -> DataFrame:
        edges = self.edges
        with self.timer("coreness"):
            return stored(coreness.coreness(edges, self._vertices), "cores")

    @cached_property
    def _forest(self) -> forest.Forest:
        cores = self.cores
        with self.timer("forest"):
            nodes, membership = forest.build(self.edges, cores, self._builder)
            return stored(nodes, "nodes"), stored(membership, "membership")

    @property
    def nodes(self) -> DataFrame:
        return self._forest[0]

    @property
    def membership(self) -> DataFrame:
        return self._forest[1]

    @cached_property
    def profile(self) -> DataFrame:
        cores = self.cores
        with self.timer("profile"):
            return stored(profile.compute(self.edges, cores), "profile")


def solve(edges: DataFrame, vertices: DataFrame | None = None, builder: str | None = None) -> Solved:
    """Coreness, forest and profile, all made now and stored for every later search."""
    s = Solved(edges, vertices, builder)
    s.nodes, s.profile  # noqa: B018
    return s


def run(edges: DataFrame, metric: str = "average_degree", vertices: DataFrame | None = None) -> DataFrame:
    s = solve(edges, vertices)
    return search.best_core(s.edges, s.membership, s.nodes, metric, s.profile)
