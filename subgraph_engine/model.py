"""Property graphs as two DataFrames, and the three versions of a graph around a batch of updates."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Kinds of values that properties have.
KINDS = {"long": "l", "integer": "l", "short": "l", "byte": "l", "double": "d", "float": "d", "boolean": "b", "string": "s"}
FIXED_EDGE, FIXED_VERTEX = ("eid", "src", "dst"), ("vid",)


def property_column(df: DataFrame, key: str, kind: str = "s") -> Column | None:
    """The declared column of a property, else its value of one kind in the overflow map `extra`; None if the frame has neither."""
    if key in df.columns:
        return F.col(key)
    if "extra" in df.columns:
        return F.col("extra").getItem(key).getField(kind)
    return None


@dataclass(frozen=True)
class PropertyGraph:
    """edges: eid, src, dst and property columns; vertices: vid and property columns. Both may have `extra`, a map for undeclared keys."""

    vertices: DataFrame
    edges: DataFrame
    simple: bool = False  # no two edges share both ends, so that pairs need no dedupe
    index: tuple[DataFrame, DataFrame] | None = None  # adjacency by source and by target, kept in memory

    @classmethod
    def from_frames(cls, vertices: DataFrame | None, edges: DataFrame) -> PropertyGraph:
        if vertices is None:
            vertices = edges.select(F.col("src").alias("vid")).union(edges.select("dst")).distinct()
        if "eid" not in edges.columns:
            edges = edges.withColumn("eid", F.xxhash64("src", "dst"))
        return cls(vertices, edges)

    def with_properties(self, owner: str, values: DataFrame) -> PropertyGraph:
        """Add property columns to the vertices (by vid) or edges (by eid); rows without values get nulls, which no predicate accepts."""
        key = "vid" if owner == "vertex" else "eid"
        if owner == "vertex":
            return PropertyGraph(self.vertices.join(values, key, "left"), self.edges)
        return PropertyGraph(self.vertices, self.edges.join(values, key, "left"))

    def indexed(self, where: Column | str | None = None) -> PropertyGraph:
        """The distinct pairs of the edges that satisfy `where`, with both adjacency indices, computed now and kept until `release`."""
        edges = self.edges if where is None else self.edges.where(where)
        pairs = edges.select("src", "dst").distinct().withColumn("eid", F.xxhash64("src", "dst")).persist()
        graph = PropertyGraph(self.vertices, pairs, True)
        index = tuple(graph.adjacency(side).persist() for side in ("out", "in"))
        for df in (pairs, *index):
            df.count()
        return PropertyGraph(self.vertices, pairs, True, index)

    def release(self) -> None:
        for df in (self.edges, *(self.index or ())):
            df.unpersist()

    @cached_property
    def n_edges(self) -> int:
        """Distinct pairs, counted once; decides whether adjacency may be broadcast."""
        return self.edges.count() if self.simple else self.edges.select("src", "dst").distinct().count()

    def pairs(self) -> DataFrame:
        pairs = self.edges.select("src", "dst")
        return pairs if self.simple else pairs.distinct()

    def adjacency(self, side: str = "out", keep: Iterable[str] = (), chunk: int | None = None) -> DataFrame:
        """(vid, nbrs): sorted neighbour arrays; with `keep`, arrays of (nbr, eid, properties); with `chunk`, hubs in rows of that many."""
        own, other = ("src", "dst") if side == "out" else ("dst", "src")
        if keep:
            item = F.struct(F.col(other).alias("nbr"), "eid", *keep)
            return self.edges.groupBy(F.col(own).alias("vid")).agg(F.array_sort(F.collect_list(item)).alias("nbrs"))
        pairs = self.edges.select(F.col(own).alias("vid"), F.col(other).alias("nbr")).distinct()
        if chunk:
            bucket = F.pmod(F.xxhash64("nbr"), F.ceil(F.col("degree") / chunk)).cast("int")
            degree = pairs.groupBy("vid").agg(F.count("*").alias("degree"))
            pairs = pairs.join(degree, "vid").withColumn("chunk", bucket)
            return pairs.groupBy("vid", "chunk").agg(F.array_sort(F.collect_list("nbr")).alias("nbrs"))
        return pairs.groupBy("vid").agg(F.array_sort(F.collect_list("nbr")).alias("nbrs"))

    def degrees(self) -> DataFrame:
        """(vid, out_degree, in_degree) over distinct pairs."""
        pairs = self.pairs()
        out = pairs.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("out_degree"))
        into = pairs.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("in_degree"))
        zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
        return out.join(into, "vid", "full").select("vid", zero("out_degree"), zero("in_degree"))


def typed_map(pairs: dict[str, Column], kinds: dict[str, str]) -> Column:
    """An overflow map of typed values: key -> (kind, l, d, b, s)."""
    entries = []
    for key, value in pairs.items():
        kind = kinds[key]
        slots = [value.cast(t).alias(k) if k == kind else F.lit(None).cast(t).alias(k) for k, t in (("l", "long"), ("d", "double"), ("b", "boolean"), ("s", "string"))]
        entries.append(F.struct(F.lit(key).alias("k"), F.struct(F.lit(kind).alias("kind"), *slots).alias("v")))
    return F.map_from_entries(F.array(*entries))


UPDATE_SCHEMA = T.StructType([T.StructField("op_seq", T.LongType()), T.StructField("op", T.StringType()), T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])


def normalize_batch(current: DataFrame, updates: DataFrame, key: tuple[str, ...] | None = None) -> DataFrame:
    """Net signed edges of a batch: the last operation on an edge wins; inserting what is there and deleting what isn't are dropped.

    current: edges with src, dst and, if edges are told apart by it, eid. updates: op_seq, op ('+' or '-') and the edges' columns.
    """
    key = list(key or (("src", "dst", "eid") if "eid" in current.columns and "eid" in updates.columns else ("src", "dst")))
    data = [c for c in updates.columns if c not in ("op_seq", "op")]
    last = updates.groupBy(*key).agg(F.max_by(F.struct("op", *data), "op_seq").alias("u")).select("u.*")
    there = current.select(*key).distinct()
    plus = last.where("op = '+'").join(there, key, "left_anti").select(*data).withColumn("sgn", F.lit(1))
    gone = last.where("op = '-'").select(*key)
    minus = current.join(gone, key, "left_semi")
    have = [c for c in current.columns]
    plus = plus.select(*[F.col(c) if c in data else F.lit(None).cast(current.schema[c].dataType).alias(c) for c in have], "sgn")
    return plus.unionByName(minus.select(*have).withColumn("sgn", F.lit(-1)))


@dataclass(frozen=True)
class GraphVersions:
    """Current, Delta (with `sgn`) and New; New is a view. Vertex property changes come as a second set of vertices."""

    current: PropertyGraph
    delta: DataFrame
    new_vertices: DataFrame | None = None
    key: tuple[str, ...] = field(default=("src", "dst"))
    tagged: DataFrame | None = None  # all edges of Current and New with `_c` and `_n`, whether they are in either

    @classmethod
    def of(cls, current: PropertyGraph, updates: DataFrame, new_vertices: DataFrame | None = None) -> GraphVersions:
        key = ("src", "dst") if current.simple or "eid" not in updates.columns else ("src", "dst", "eid")
        return cls(current, normalize_batch(current.edges, updates, key), new_vertices, key)

    @classmethod
    def held(cls, current: PropertyGraph, updates: DataFrame, new_vertices: DataFrame | None = None) -> GraphVersions:
        """The same, with the three versions as filters on one relation that a single join of edges and updates makes, and that is kept in
        memory until `release`."""
        plain = cls.of(current, updates, new_vertices)
        key, columns = list(plain.key), current.edges.columns
        data = [c for c in updates.columns if c not in ("op_seq", "op")]
        last = updates.groupBy(*key).agg(F.max_by(F.struct("op", *data), "op_seq").alias("u")).select(*[F.col(f"u.{c}").alias(c if c in key else f"_{c}") for c in ("op", *data)])
        both = current.edges.withColumn("_c", F.lit(True)).join(last, key, "full").withColumn("_c", F.coalesce("_c", F.lit(False)))
        after = F.when(F.col("_op") == "+", True).when(F.col("_op") == "-", False).otherwise(F.col("_c"))
        value = lambda c: F.col(c) if c in key else F.when(F.col("_c"), F.col(c)).otherwise(F.col(f"_{c}") if c in data else F.lit(None)).alias(c)
        tagged = both.select(*[value(c) for c in columns], "_c", after.alias("_n")).where("_c OR _n").persist()
        version = lambda at: PropertyGraph(current.vertices, tagged.where(at).select(*columns), current.simple)
        delta = tagged.where("_c <> _n").select(*columns, F.when(F.col("_n"), 1).otherwise(-1).alias("sgn"))
        return cls(version("_c"), delta, new_vertices, plain.key, tagged)

    def release(self) -> None:
        if self.tagged is not None:
            self.tagged.unpersist()

    @cached_property
    def new(self) -> PropertyGraph:
        if self.tagged is not None:
            vertices = self.new_vertices if self.new_vertices is not None else self.current.vertices
            return PropertyGraph(vertices, self.tagged.where("_n").select(*self.current.edges.columns), self.current.simple and self.key == ("src", "dst"))
        gone = self.delta.where("sgn < 0").select(*self.key)
        kept = self.current.edges.join(gone, list(self.key), "left_anti").select(*self.current.edges.columns)
        edges = kept.unionByName(self.delta.where("sgn > 0").select(*self.current.edges.columns))
        vertices = self.new_vertices if self.new_vertices is not None else self.current.vertices
        return PropertyGraph(vertices, edges, self.current.simple and self.key == ("src", "dst"))

    def edges(self, version: str) -> DataFrame:
        """c, d or n."""
        return {"c": lambda: self.current.edges, "d": lambda: self.delta, "n": lambda: self.new.edges}[version]()
