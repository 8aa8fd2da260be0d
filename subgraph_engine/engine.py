"""The front door: graphs by name, queries and triggers as text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .lang import Query, parse_query
from .model import GraphVersions, PropertyGraph, property_column
from .operators.delta import delta_match
from .operators.extend import match
from .pattern import PatternGraph
from .plans import logical
from .sources import graphs


class Engine:
    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.graph: PropertyGraph | None = None

    def load_graph(self, name: str, folder: str, **options) -> Engine:
        """name: a builder in sources.graphs, such as `transfer_graph`."""
        self.graph = getattr(graphs, name)(self.spark, folder, **options)
        return self

    def match(self, text: str, **options) -> DataFrame:
        """The matches of a textual query with its RETURN list applied; aggregates group by the other items."""
        query = parse_query(text)
        return project(self.graph, query, match(self.graph, query, **options))

    def explain(self, text: str, order: list[str] | None = None) -> str:
        return logical.explain(logical.build_plan(parse_query(text).pattern, order))

    def sql_match(self, text: str, view: str) -> DataFrame:
        """Register the result as a view for further SQL."""
        df = self.match(text)
        df.createOrReplaceTempView(view)
        return df

    def changes(self, updates: DataFrame, query: str | Query | PatternGraph, on: str = "ALL") -> DataFrame:
        return delta_match(GraphVersions.of(self.graph, updates), query, on)


def project(graph: PropertyGraph, query: Query, df: DataFrame) -> DataFrame:
    if not query.returns:
        return df
    out = []
    for expr, alias in query.returns:
        if "." in expr:
            owner, key = expr.split(".")
            if f"{owner}__{key}" not in df.columns:
                if owner not in query.pattern.variables:
                    raise ValueError(f"{expr}: edge properties can be returned where a filter reads them")
                v = graph.vertices
                df = df.join(v.select(F.col("vid").alias(owner), property_column(v, key).alias(f"{owner}__{key}")), owner, "left")
            out.append((f"{owner}__{key}", alias, False))
        else:
            out.append((expr, alias, expr == "count(*)"))
    if any(agg for *_, agg in out):
        keys = [F.col(c).alias(a) for c, a, agg in out if not agg]
        return df.groupBy(*keys).agg(*[F.count("*").alias(a) for _, a, agg in out if agg])
    return df.select(*[F.col(c).alias(a) for c, a, _ in out])
