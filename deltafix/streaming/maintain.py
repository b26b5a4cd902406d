"""Answers kept fresh while updates stream in."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from deltafix.fixpoint.engine import FixpointResult, Metrics
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import cc, dfs, lcc, sim, sssp
from deltafix.session import fresh_path, written
from deltafix.sources.tables import StateStore

#: Names of the store that are not answers; 'batches' is committed last and makes a version count.
_BATCHES, _EDGES, _VERTICES, _CHANGES, _MOVES = "batches", "graph-edges", "graph-vertices", "edge-changes", "vertex-changes"


@dataclass
class Maintainer:
    """Several answers over one graph. A batch is one version of all of them; a
    version that is committed already is not applied again, so a replayed
    micro-batch changes nothing.

    The store has the first graph (version -1), the updates of each version and
    the answers of each. A Maintainer on a store with versions goes on from the
    last one: it lays the updates over the first graph and reads the answers, and
    `graph` is not looked at.

    wanted: algorithm -> its options ('sssp' needs sources, 'sim' a pattern).
    """

    spark: SparkSession
    graph: PropertyGraph
    wanted: dict[str, dict]
    store: str
    version: int = -1
    results: dict[str, FixpointResult] = field(default_factory=dict)

    def __post_init__(self):
        self.states = StateStore(self.spark, self.store)
        unknown = set(self.wanted) - {"sssp", "cc", "sim", "lcc", "dfs"}
        if unknown:
            raise ValueError(f"unknown algorithms {', '.join(sorted(unknown))}")
        done = self.states.versions(_BATCHES)
        if done:
            self.version = done[-1]
            self.graph = self._restored(done)
        else:
            self.graph = self.graph.stored()
            self.states.commit(_VERTICES, -1, self.graph.vertices)
            self.states.commit(_EDGES, -1, self.graph.edges)
        for name, options in self.wanted.items():
            if self.version in self.states.versions(name):
                clock = self.states.meta(name, self.version)["clock"]
                self.results[name] = FixpointResult(self.states.read(name, self.version), Metrics(), clock=clock)
            else:
                self._commit(name, self._first(name, options))
        if not done:
            self.states.commit(_BATCHES, -1, self.graph.vertices.limit(0), {"directed": self.graph.directed})

    def _first(self, name: str, options: dict) -> FixpointResult:
        batch = {"sssp": lambda: sssp.batch(self.graph, options["sources"]), "cc": lambda: cc.batch(self.graph), "sim": lambda: sim.batch(self.graph, options["pattern"]), "lcc": lambda: lcc.batch(self.graph), "dfs": lambda: dfs.batch(self.graph)}
        return batch[name]()

    def _restored(self, done: list[int]) -> PropertyGraph:
        first = PropertyGraph(self.states.read(_VERTICES, -1), self.states.read(_EDGES, -1), self.states.meta(_BATCHES, done[0])["directed"])
        # version by version, as a vertex that is deleted takes its edges with it
        out = first.stored()
        for n in done:
            if n >= 0:
                moves = self.states.read(_MOVES, n) if n in self.states.versions(_MOVES) else None
                out = out.apply(UpdateBatch.of(self.states.read(_CHANGES, n), moves))
        return out

    def _commit(self, name: str, result: FixpointResult) -> None:
        """The answer that counts is that of the first attempt at a version."""
        if not self.states.commit(name, self.version, result.state, {"clock": result.clock}):
            result = FixpointResult(self.states.read(name, self.version), result.metrics, result.changes, self.states.meta(name, self.version)["clock"])
        self.results[name] = result

    def advance(self, batch: UpdateBatch, version: int | None = None) -> dict[str, FixpointResult]:
        """Apply one batch to the graph and all answers, and commit them."""
        version = self.version + 1 if version is None else version
        if version <= self.version:
            return self.results
        batch = UpdateBatch.of(written(batch.edges, "batch"), batch.vertices)
        if not self.states.commit(_CHANGES, version, batch.edges):
            batch = UpdateBatch.of(self.states.read(_CHANGES, version), batch.vertices)
        if batch.vertices is not None:
            self.states.commit(_MOVES, version, batch.vertices)
        step = {"sssp": lambda r, o: sssp.incremental(self.graph, r, batch, o["sources"]), "cc": lambda r, o: cc.incremental(self.graph, r, batch), "sim": lambda r, o: sim.incremental(self.graph, r, batch, o["pattern"]), "lcc": lambda r, o: lcc.incremental(self.graph, r, batch), "dfs": lambda r, o: dfs.incremental(self.graph, r, batch)}
        new = {k: step[k](r, self.wanted[k]) for k, r in self.results.items()}
        self.graph = self.graph.apply(batch)
        self.version = version
        for k, r in new.items():
            self._commit(k, r)
        self.states.commit(_BATCHES, version, self.graph.vertices.limit(0), {"directed": self.graph.directed})
        return self.results

    def as_stream(self, updates: DataFrame, checkpoint: str | None = None):
        """A streaming query that advances by micro-batches of an update stream."""
        marks = checkpoint or fresh_path(self.spark, "maintain-marks")
        return updates.writeStream.option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(lambda df, n: self.advance(UpdateBatch.of(df), n) and None).start()
