"""Graphs and update batches as DataFrames."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import Keyed

VERTEX = ("id", "label")
EDGE = ("src", "dst", "w", "label")
UPDATE = ("seq", "op", "src", "dst", "w", "label")
#: What one component of an id is worth where several kinds of things share a graph.
KIND = 10**12


class GraphError(ValueError):
    """An input that breaks the rules of the data model."""


def _need(df: DataFrame, columns: tuple[str, ...], what: str) -> None:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise GraphError(f"{what} without column(s) {', '.join(missing)}; it has {', '.join(df.columns)}")


@dataclass(frozen=True)
class PropertyGraph:
    """vertices(id, label) and edges(src, dst, w, label), one row for each edge.

    An undirected edge is stored once, with src < dst. Loops are kept if directed
    and dropped if not.
    """

    vertices: DataFrame
    edges: DataFrame
    directed: bool = True
    #: The same rows by key, if `stored`: vertices by id, arcs by src and by dst.
    tables: tuple[Keyed, Keyed, Keyed] | None = None

    @classmethod
    def of(cls, vertices: DataFrame | None, edges: DataFrame, directed: bool = True) -> PropertyGraph:
        """Normalise: types, defaults, one row for each edge (least weight), all end points."""
        _need(edges, ("src", "dst"), "an edge table")
        w = F.col("w").cast("long") if "w" in edges.columns else F.lit(1).cast("long")
        label = F.col("label").cast("string") if "label" in edges.columns else F.lit(None).cast("string")
        e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), w.alias("w"), label.alias("label"))
        if not directed:
            e = e.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w", "label")
        e = e.groupBy("src", "dst").agg(F.min("w").alias("w"), F.min("label").alias("label"))
        if vertices is None:
            vertices = e.select(F.explode(F.array("src", "dst")).alias("id")).distinct().withColumn("label", F.lit(None).cast("string"))
        _need(vertices, ("id",), "a vertex table")
        own = F.col("label").cast("string") if "label" in vertices.columns else F.lit(None).cast("string")
        return cls(vertices.select(F.col("id").cast("long").alias("id"), own.alias("label")), e, directed)

    def validate(self) -> PropertyGraph:
        """Raise on null keys, repeated ids, negative weights and missing end points."""
        v = self.vertices.agg(F.count("*").alias("n"), F.count_distinct("id").alias("d"), F.count("id").alias("k")).first()
        if v.k < v.n:
            raise GraphError("a vertex without id")
        if v.d < v.n:
            raise GraphError("a vertex id that occurs twice")
        bad = self.edges.agg(F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("missing"), F.count_if(F.col("w") < 0).alias("negative")).first()
        if bad.missing:
            raise GraphError("an edge without an end point")
        if bad.negative:
            raise GraphError("an edge with a negative weight")
        ends = self.edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        if ends.join(self.vertices, "id", "left_anti").limit(1).count():
            raise GraphError("an edge to a vertex that the graph does not have")
        return self

    @property
    def arcs(self) -> DataFrame:
        """(src, dst, w) in both directions if undirected."""
        e = self.edges.select("src", "dst", "w")
        return e if self.directed else e.union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))

    def with_edges(self, edges: DataFrame) -> PropertyGraph:
        return replace(self, edges=edges, tables=None)

    def settled(self, name: str = "edges") -> PropertyGraph:
        """The same with edges and vertices written: a graph after many batches must not
        carry the plans of them all, which double with each."""
        from deltafix.session import written

        return replace(self.with_edges(written(self.edges, name)), vertices=written(self.vertices, "vertices"))

    def stored(self) -> PropertyGraph:
        """This graph with its vertices and arcs written by key, for updates that touch little."""
        e = self.edges.select("src", "dst", "w", "label")
        both = e if self.directed else e.union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w", "label"))
        n = both.count()
        out = Keyed.write(both, "src", ("src", "dst"), "arcs-out", n)
        into = Keyed.write(both, "dst", ("src", "dst"), "arcs-in", n) if self.directed else out
        return self.of_tables(Keyed.write(self.vertices.select("id", "label"), "id", ("id",), "vertices"), out, into, self.directed)

    @classmethod
    def of_tables(cls, vertices: Keyed, out: Keyed, into: Keyed, directed: bool) -> PropertyGraph:
        edges = out.near().select("src", "dst", "w", "label")
        return cls(vertices.near(), edges if directed else edges.where("src < dst"), directed, (vertices, out, into))

    def out_arcs(self, frontier: DataFrame | None = None, column: str = "v") -> DataFrame:
        """(src, dst, w); of a stored graph at least those that leave a local frontier."""
        return self.tables[1].near(frontier, column).select("src", "dst", "w") if self.tables else self.arcs

    def in_arcs(self, frontier: DataFrame | None = None, column: str = "v") -> DataFrame:
        """(src, dst, w); of a stored graph at least those that enter a local frontier."""
        if not self.tables:
            return self.arcs
        if self.directed:
            return self.tables[2].near(frontier, column).select("src", "dst", "w")
        return self.out_arcs(frontier, column).select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")

    def vertices_at(self, frontier: DataFrame, column: str = "v") -> DataFrame:
        """(id, label) of at least the vertices that a local frontier has."""
        return self.tables[0].near(frontier, column) if self.tables else self.vertices

    def apply(self, batch: UpdateBatch) -> PropertyGraph:
        from .delta import apply_updates

        return apply_updates(self, batch)


@dataclass(frozen=True)
class UpdateBatch:
    """Edge updates (seq, op '+' or '-', src, dst, w, label), and vertex updates
    (seq, op, id, label), each numbered in the order they happen."""

    edges: DataFrame
    vertices: DataFrame | None = None

    @classmethod
    def of(cls, edges: DataFrame, vertices: DataFrame | None = None) -> UpdateBatch:
        _need(edges, ("op", "src", "dst"), "an update table")
        get = lambda c, kind, default: (F.col(c) if c in edges.columns else F.lit(default)).cast(kind).alias(c)
        return cls(edges.select(get("seq", "long", 0), F.col("op"), F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), get("w", "long", 1), get("label", "string", None)), vertices)


def last_of(df: DataFrame, keys: list[str]) -> DataFrame:
    """The last row by seq of each key; of equal seq, a '-' comes last."""
    latest = Window.partitionBy(*keys).orderBy(F.desc("seq"), F.desc(F.col("op") == "-"))
    return df.withColumn("_n", F.row_number().over(latest)).where("_n = 1").drop("_n")
