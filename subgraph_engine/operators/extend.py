"""The vertex-at-a-time join as DataFrame plans.

A step binds one variable. With one list it is an equi-join. With several, `propose_verify` looks up the length of each list, proposes the
neighbours in the shortest and verifies the others by left-semi joins on the pair: proposals stay within the sum of the smallest lengths, which
is what keeps the join within its worst-case bound. `array` and `gallop` ship whole adjacency lists, for graphs whose adjacency may be
broadcast; `static` always proposes from the first list; `hypercube` runs all steps after one shuffle.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..lang import Query, parse_query
from ..model import GraphVersions, PropertyGraph, property_column
from ..pattern import PatternGraph, PEdge, Pred, Prop
from ..plans.logical import ListRef, LogicalPlan, Step, build_plan, choose_order
from .kernels import gallop_arrays

#: Distinct edges up to which adjacency lists are broadcast: 16 bytes each.
BROADCAST_EDGES = 2_000_000
STRATEGIES = ("auto", "propose_verify", "static", "array", "gallop", "hypercube")


def kind_of(pred: Pred) -> str:
    """Which slot of an overflow property a predicate reads, by its literals."""
    for a in pred.args:
        if isinstance(a, bool):
            return "b"
        if isinstance(a, int):
            return "l"
        if isinstance(a, float):
            return "d"
    return "s"


def condition(df: DataFrame, preds: tuple[Pred, ...], id_column: str = "vid") -> Column | None:
    """All predicates over the columns of df; None if there are none."""
    cs = [p.column(lambda q, k=kind_of(p): F.col(id_column) if q.key == "id" else property_column(df, q.key, k)) for p in preds]
    return reduce(Column.__and__, cs) if cs else None


@dataclass
class Relations:
    """The edge relation of each pattern edge and the ids of each predicated variable, by version."""

    pattern: PatternGraph
    versions: dict[str, PropertyGraph]
    bag: bool = False
    small: bool = False
    delta: DataFrame | None = None
    _made: dict = field(default_factory=dict)

    def extra(self, e: PEdge) -> list[str]:
        """Columns that an edge's relation has beside src and dst: with them, parallel edges are told apart."""
        carried = self.pattern.carried().get(e.name)
        return ["eid", *carried] if carried else ["eid"] if self.bag else []

    def edges(self, name: str, version: str) -> DataFrame:
        """(src, dst, then `name__property` columns) with the edge's predicates applied; delta relations have sgn too."""
        if (name, version) not in self._made:
            e = self.pattern.edge(name)
            self._made[name, version] = self._delta(e) if version == "d" else self._filtered(e, self.versions[version].edges, self.versions[version].simple)
        return self._made[name, version]

    def _filtered(self, e: PEdge, df: DataFrame, simple: bool) -> DataFrame:
        c = condition(df, e.preds)
        df = df if c is None else df.where(c)
        for var, pred in self.pattern.vertex_preds:  # a constant vertex id reaches every scan that touches it
            if pred.op == "=" and pred.args[0] == Prop(var, "id"):
                for end, col in ((e.src, "src"), (e.dst, "dst")):
                    df = df.where(F.col(col) == pred.args[1]) if end == var else df
        if e.src == e.dst:
            df = df.where("src = dst")
        extra = self.extra(e)
        if not extra:
            pairs = df.select("src", "dst")
            return pairs if simple else pairs.distinct()
        return df.select("src", "dst", *[(property_column(df, k) if k != "eid" else F.col("eid")).alias(f"{e.name}__{k}") for k in extra])

    def _delta(self, e: PEdge) -> DataFrame:
        """What the batch changes in this edge's relation: only touched pairs are compared, so a pair that another edge still supports, or that
        the predicate never accepted, is no change."""
        if self.versions["c"].simple:  # without parallel edges, the accepted changes of a pair add up to its net change
            plus, minus = (self._filtered(e, self.delta.where(F.col("sgn") == s), True).withColumn("sgn", F.lit(s)) for s in (1, -1))
            return plus.unionByName(minus).groupBy(*[c for c in plus.columns if c != "sgn"]).agg(F.sum("sgn").cast("int").alias("sgn")).where("sgn <> 0")
        touched = F.broadcast(self.delta.select("src", "dst").distinct()) if self.small else self.delta.select("src", "dst").distinct()
        new, old = (self.edges(e.name, v).join(touched, ["src", "dst"], "left_semi") for v in ("n", "c"))
        columns = new.columns
        return new.join(old, columns, "left_anti").withColumn("sgn", F.lit(1)).unionByName(old.join(new, columns, "left_anti").withColumn("sgn", F.lit(-1)))

    def vertices(self, var: str, version: str) -> DataFrame | None:
        """(var[, sgn]) ids that satisfy the variable's predicates; None if it has none beside a constant id."""
        preds = tuple(p for v, p in self.pattern.vertex_preds if v == var)
        if not preds:
            return None
        if version == "d":
            new, old = self.vertices(var, "n"), self.vertices(var, "c")
            return new.join(old, var, "left_anti").withColumn("sgn", F.lit(1)).unionByName(old.join(new, var, "left_anti").withColumn("sgn", F.lit(-1)))
        df = self.versions[version].vertices
        return df.where(condition(df, preds)).select(F.col("vid").alias(var)).distinct()

    def adjacent(self, ref: ListRef, var: str, name: str) -> DataFrame:
        """(bound variable, sorted array of its neighbours): from the graph's index if the pattern edge has no predicate of its own."""
        graph = self.versions.get(ref.version) if ref.version != "d" else None
        pinned = any(pred.op == "=" and pred.args[0].key == "id" for v, pred in self.pattern.vertex_preds if isinstance(pred.args[0], Prop))
        if graph is not None and graph.index and not self.pattern.edge(ref.edge).preds and not pinned:
            return graph.index[ref.side == "in"].select(F.col("vid").alias(ref.of), F.col("nbrs").alias(name))
        return self.oriented(ref, var).groupBy(ref.of).agg(F.array_sort(F.collect_set(var)).alias(name))

    def oriented(self, ref: ListRef, var: str) -> DataFrame:
        """The list's relation as (bound variable, new variable, extra columns)."""
        rel = self.edges(ref.edge, ref.version)
        a, b = ("src", "dst") if ref.side == "out" else ("dst", "src")
        return rel.select(F.col(a).alias(ref.of), F.col(b).alias(var), *[c for c in rel.columns if c not in ("src", "dst")])


def propose_verify(prefix: DataFrame, step: Step, rels: Relations, static: bool = False) -> DataFrame:
    """prefix with step.var: each prefix takes its candidates from one list, the shortest, and the others verify them.

    All lists are one relation keyed by (list, vertex) for that, so the prefix is computed once and the plan grows by one join for each list.
    """
    lists = [rels.oriented(r, step.var) for r in step.lists]
    ofs = [r.of for r in step.lists]
    if static or len(lists) == 1:
        grown, verify = prefix.join(lists[0], ofs[0]), range(1, len(lists))
    else:
        every = reduce(DataFrame.unionByName, [(rel if len(rel.columns) == 2 else rel.select(of, step.var).distinct()).select(F.lit(i).alias("_list"), F.col(of).alias("_at"), step.var) for i, (of, rel) in enumerate(zip(ofs, lists, strict=True))])
        lengths = every.groupBy("_list", "_at").agg(F.count("*").alias("_n"))
        routed = prefix
        for i, of in enumerate(ofs):
            routed = routed.join(lengths.where(F.col("_list") == i).select(F.col("_at").alias(of), F.col("_n").alias(f"_n{i}")), of)
        best = F.least(*[F.struct(F.col(f"_n{i}").alias("n"), F.lit(i).alias("list"), F.col(of).alias("at")) for i, of in enumerate(ofs)])
        routed = routed.select(*prefix.columns, best.alias("_best")).select(*prefix.columns, F.col("_best.list").alias("_list"), F.col("_best.at").alias("_at"))
        grown, verify = routed.join(every, ["_list", "_at"]).drop("_list", "_at"), range(len(lists))
    for j in verify:
        grown = grown.join(lists[j], [ofs[j], step.var], "left_semi" if len(lists[j].columns) == 2 else "inner")
    return grown


def proposals(prefix: DataFrame, step: Step, rels: Relations) -> DataFrame:
    """How many neighbours a step proposes: the sum over prefixes of the shortest list's length."""
    for i, ref in enumerate(step.lists):
        rel = rels.oriented(ref, step.var)
        prefix = prefix.join(rel.groupBy(ref.of).agg(F.count("*").alias(f"_d{i}")), ref.of)
    ds = [F.col(f"_d{i}") for i in range(len(step.lists))]
    return prefix.agg(F.coalesce(F.sum(F.least(*ds) if len(ds) > 1 else ds[0]), F.lit(0)).alias("proposals"))


def intersect_arrays(prefix: DataFrame, step: Step, rels: Relations, kernel: str) -> DataFrame:
    """Join whole adjacency lists to each prefix and intersect them."""
    if any(len(rels.oriented(r, step.var).columns) > 2 for r in step.lists):
        return propose_verify(prefix, step, rels)
    columns = prefix.columns
    for i, ref in enumerate(step.lists):
        adj = rels.adjacent(ref, step.var, f"_n{i}")
        prefix = prefix.join(F.broadcast(adj) if rels.small else adj, ref.of)
    both = F.array_intersect if kernel == "array" else gallop_arrays
    meet = reduce(both, [F.col(f"_n{i}") for i in range(len(step.lists))])
    return prefix.select(*columns, F.explode(meet).alias(step.var))


def extend(prefix: DataFrame, step: Step, rels: Relations, strategy: str, vertex_version: str = "c", allow_cross: bool = False) -> DataFrame:
    """prefix with the step's variable bound, filters applied."""
    if not step.lists:
        if not allow_cross:
            raise ValueError(f"{step.var} has no edge to the variables before it: that is a Cartesian product, which has to be allowed")
        prefix = prefix.crossJoin(domain(rels, step))
    elif len(step.lists) == 1 or strategy in ("propose_verify", "static"):
        prefix = propose_verify(prefix, step, rels, strategy == "static")
    else:
        prefix = intersect_arrays(prefix, step, rels, strategy)
    return finish(prefix, step, rels, vertex_version)


def domain(rels: Relations, step: Step) -> DataFrame:
    """Candidates of a variable without lists: ends of the pattern edges at it, current version of each."""
    ends = [rels.edges(e.name, "c").select(F.col("src" if e.src == step.var else "dst").alias(step.var)).distinct() for e in rels.pattern.edges if step.var in (e.src, e.dst)]
    out = ends[0]
    for x in ends[1:]:
        out = out.join(x, step.var, "left_semi")
    return out


def finish(prefix: DataFrame, step: Step, rels: Relations, vertex_version: str | None = "c") -> DataFrame:
    """Self-loops, vertex predicates, residual filters and distinctness that become decidable at this step."""
    for r in step.loops:
        loop = rels.edges(r.edge, r.version)
        prefix = prefix.join(loop.select(F.col("src").alias(step.var), *[c for c in loop.columns if c not in ("src", "dst")]), step.var)
    if vertex_version and step.vertex_preds:
        prefix = prefix.join(rels.vertices(step.var, vertex_version), step.var, "left_semi")
    for p in step.filters:
        names = {e.name for e in rels.pattern.edges}
        for q in sorted(set(p.props()), key=repr):
            if q.owner not in names and q.key != "id" and f"{q.owner}__{q.key}" not in prefix.columns:
                v = rels.versions["c"].vertices
                prefix = prefix.join(v.select(F.col("vid").alias(q.owner), property_column(v, q.key).alias(f"{q.owner}__{q.key}")), q.owner, "left")
        prefix = prefix.where(p.column(lambda q: F.col(q.owner) if q.key == "id" else F.col(f"{q.owner}__{q.key}")))
    for a, b in step.distinct:
        prefix = prefix.where(F.col(a) != F.col(b))
    return prefix


def prefixes(plan: LogicalPlan, rels: Relations, strategy: str, allow_cross: bool = False, seed: DataFrame | None = None, vertex_versions: dict[str, str] | None = None) -> list[DataFrame]:
    """Q_2 ... Q_m (Q_1 too if the second variable needs a product)."""
    vv = vertex_versions or {}
    out, start = [], 1
    if seed is not None:
        prefix = seed
        start = len([c for c in plan.order if c in seed.columns])
    else:
        first, second = plan.steps[0], plan.steps[1] if len(plan.steps) > 1 else None
        if second and second.lists:
            prefix = rels.oriented(second.lists[0], second.var)
            prefix = finish(prefix, first, rels, vv.get(first.var, "c"))
            for r in second.lists[1:]:
                other = rels.oriented(r, second.var)
                prefix = prefix.join(other, [r.of, second.var], "left_semi" if len(other.columns) == 2 else "inner")
            prefix = finish(prefix, second, rels, vv.get(second.var, "c"))
            start = 2
        else:
            prefix = domain(rels, first)
            prefix = finish(prefix, first, rels, vv.get(first.var, "c"))
    out.append(prefix)
    for step in plan.steps[start:]:
        prefix = extend(prefix, step, rels, strategy, vv.get(step.var, "c"), allow_cross)
        out.append(prefix)
    return out


def as_pattern(query: str | Query | PatternGraph) -> PatternGraph:
    if isinstance(query, str):
        query = parse_query(query)
    return query.pattern if isinstance(query, Query) else query


def pick_strategy(graph: PropertyGraph, strategy: str) -> tuple[str, bool]:
    """The strategy to use and whether adjacency may be broadcast: that is for indexed graphs, whose edges are counted. Without an index, `auto`
    proposes and verifies, and leaves broadcasting to the sizes that are measured at run time."""
    if strategy not in STRATEGIES:
        raise ValueError(f"no strategy {strategy!r}")
    if strategy == "auto":
        small = bool(graph.index) and graph.n_edges <= BROADCAST_EDGES
        return ("array" if small else "propose_verify"), small
    return strategy, strategy in ("array", "gallop") and graph.n_edges <= BROADCAST_EDGES


def match(
    graph: PropertyGraph, query: str | Query | PatternGraph, order: list[str] | str | None = None, strategy: str = "auto", distinct_vertices: bool | list[tuple[str, str]] = False, bag: bool = False, unique_instances: bool = False, allow_cross: bool = False
) -> DataFrame:
    """All instances of a pattern, one row of vertex ids each; in bag mode, and where residual filters read edges, with edge ids too.

    order: the variables, or 'cost' to break ties of the default order by the average lengths of their lists.
    Homomorphisms unless distinct_vertices; unique_instances keeps one row of each set that the pattern's symmetries map onto each other.
    """
    pattern = as_pattern(query)
    if distinct_vertices:
        pattern = pattern.all_distinct() if distinct_vertices is True else PatternGraph(pattern.edges, pattern.vertex_preds, pattern.residual, tuple(distinct_vertices))
    if order == "cost":
        from ..functions.measures import degree_costs

        order = choose_order(pattern, cost=degree_costs(graph, pattern))
    strategy, small = pick_strategy(graph, strategy)
    if strategy == "hypercube":
        from .hypercube import hypercube

        out = hypercube(graph, pattern)
    else:
        plan = build_plan(pattern, order or choose_order(pattern))
        out = prefixes(plan, Relations(pattern, {"c": graph}, bag, small), strategy, allow_cross)[-1]
    if unique_instances:
        out = out.where(canonical(pattern))
    ids = [c for c in out.columns if c.endswith("__eid")]
    return out.select(*pattern.variables, *ids)


def canonical(pattern: PatternGraph) -> Column:
    """Whether a match comes first among its images under the pattern's symmetries."""
    v = pattern.variables
    own = F.struct(*v)
    images = [F.struct(*[F.col(m[x]).alias(x) for x in v]) for m in pattern.automorphisms()]
    return reduce(Column.__and__, [own <= i for i in images])


def versioned(versions: GraphVersions, pattern: PatternGraph, bag: bool = False, small: bool = True) -> Relations:
    return Relations(pattern, {"c": versions.current, "n": versions.new}, bag, small, versions.delta)
