"""Graphs over the given tables, edge lists, and the split of a graph into a loaded part and a stream of update batches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.nearest import nearest_in_cells
from ..model import PropertyGraph, typed_map

CUSTOMER, PART, SUPPLIER, ORDER = 0, 1, 2, 3
EDGE_LIST = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])


def load_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_edge_list(spark: SparkSession, path: str, fmt: str = "csv", sep: str = "\t") -> DataFrame:
    """src and dst from text, CSV, JSON or Parquet edge lists; lines that start with # are comments."""
    reader = spark.read.schema(EDGE_LIST)
    return reader.option("sep", sep).option("comment", "#").csv(path) if fmt in ("csv", "text") else reader.format(fmt).load(path)


def vertex_id(key: str, kind: int):
    return F.col(key) * 4 + kind


def transfer_graph(spark: SparkSession, folder: str, groups: int = 4) -> PropertyGraph:
    """Users; an edge leads from each event's user to the next event's. type, value, k, grp = 1 + k % groups, ts."""
    e = load_table(spark, folder, "events")
    a = e.select("event_id", F.col("user_id").alias("src"), F.col("event_type").alias("type"), "value", F.get_json_object("props", "$.k").cast("int").alias("k"), "ts")
    b = e.select((F.col("event_id") - 1).alias("event_id"), F.col("user_id").alias("dst"))
    edges = a.join(b, "event_id").where("src <> dst").withColumn("grp", 1 + F.col("k") % groups)
    return PropertyGraph(e.select(F.col("user_id").alias("vid")).distinct(), edges.withColumnRenamed("event_id", "eid"))


def trade_graph(spark: SparkSession, folder: str) -> PropertyGraph:
    """Customers, parts and suppliers: bought, made_by, served."""
    orders, lines = load_table(spark, folder, "orders"), load_table(spark, folder, "lineitem")
    sold = lines.join(orders.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    c, p, s = vertex_id("o_custkey", CUSTOMER), vertex_id("l_partkey", PART), vertex_id("l_suppkey", SUPPLIER)
    triples = F.array(*[F.struct(a.alias("src"), b.alias("dst"), F.lit(t).alias("type")) for a, b, t in ((c, p, "bought"), (p, s, "made_by"), (s, c, "served"))])
    edges = sold.select(F.explode(triples).alias("e"), F.col("l_extendedprice").alias("price"), F.col("l_quantity").alias("quantity"), F.xxhash64("l_orderkey", "l_linenumber", "l_partkey").alias("line"))
    edges = edges.select(F.xxhash64("line", "e.type").alias("eid"), "e.src", "e.dst", "e.type", "price", "quantity")
    nil = F.lit(None).cast("string")
    vertices = (
        load_table(spark, folder, "customer").select(vertex_id("c_custkey", CUSTOMER).alias("vid"), F.lit("customer").alias("vtype"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"), nil.alias("brand"))
        .unionByName(load_table(spark, folder, "part").select(vertex_id("p_partkey", PART).alias("vid"), F.lit("part").alias("vtype"), F.lit(None).cast("int").alias("nation"), nil.alias("segment"), F.col("p_brand").alias("brand")))
        .unionByName(load_table(spark, folder, "supplier").select(vertex_id("s_suppkey", SUPPLIER).alias("vid"), F.lit("supplier").alias("vtype"), F.col("s_nationkey").alias("nation"), nil.alias("segment"), nil.alias("brand")))
    )
    return PropertyGraph(vertices, edges)


def job_host_graph(spark: SparkSession, folder: str) -> PropertyGraph:
    """Orders are jobs, suppliers hosts: depends_on the customer's previous order, runs_on each line's supplier; a host with a negative balance is down."""
    orders = load_table(spark, folder, "orders")
    job, host = vertex_id("o_orderkey", ORDER), vertex_id("l_suppkey", SUPPLIER)
    from pyspark.sql import Window

    previous = F.lag("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    depends = orders.withColumn("p", previous).where("p IS NOT NULL").select(job.alias("src"), (F.col("p") * 4 + ORDER).alias("dst"), F.lit("depends_on").alias("type"))
    runs = load_table(spark, folder, "lineitem").select((F.col("l_orderkey") * 4 + ORDER).alias("src"), host.alias("dst"), F.lit("runs_on").alias("type")).distinct()
    hosts = load_table(spark, folder, "supplier").select(vertex_id("s_suppkey", SUPPLIER).alias("vid"), F.lit("host").alias("vtype"), F.when(F.col("s_acctbal") < 0, "down").otherwise("running").alias("status"))
    jobs = orders.select(job.alias("vid"), F.lit("job").alias("vtype"), F.lit(None).cast("string").alias("status"))
    edges = depends.unionByName(runs)
    return PropertyGraph(hosts.unionByName(jobs), edges.withColumn("eid", F.xxhash64("src", "dst", "type")))


def nation_flow_graph(spark: SparkSession, folder: str) -> PropertyGraph:
    """Nations: from the customers' to the suppliers', with numbers of orders."""
    sold = load_table(spark, folder, "lineitem").select("l_orderkey", "l_suppkey").distinct()
    sold = sold.join(load_table(spark, folder, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    sold = sold.join(load_table(spark, folder, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("src")), "o_custkey")
    sold = sold.join(load_table(spark, folder, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("dst")), "l_suppkey")
    edges = sold.groupBy("src", "dst").agg(F.countDistinct("l_orderkey").alias("n_orders")).withColumn("eid", F.col("src") * 100 + F.col("dst"))
    regions = load_table(spark, folder, "region").select(F.col("r_regionkey").alias("n_regionkey"), F.col("r_name").alias("region"))
    vertices = load_table(spark, folder, "nation").join(regions, "n_regionkey").select(F.col("n_nationkey").cast("long").alias("vid"), F.col("n_name").alias("name"), "region")
    return PropertyGraph(vertices, edges)


def similarity_graph(spark: SparkSession, folder: str, k: int = 5) -> PropertyGraph:
    """Each vector and its k nearest by cosine within its label; equal similarities by id. Compared block by block. Vectors of no length have none."""
    v = load_table(spark, folder, "embeddings")
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    unit = v.withColumn("norm", norm).where("norm > 0 AND norm < double('Infinity')").select(F.col("vec_id").cast("long").alias("vec_id"), "label", F.transform("embedding", lambda x: F.try_divide(x.cast("double"), F.col("norm"))).alias("u"))
    pairs = nearest_in_cells(unit, k)
    best = pairs.groupBy("src").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("sim")).alias("far"), "dst"))), 1, k).alias("best"))
    edges = best.select("src", F.posexplode("best").alias("rank", "b")).select("src", "b.dst", (-F.col("b.far")).alias("sim"), "rank", F.xxhash64("src", "b.dst").alias("eid"))
    return PropertyGraph(v.select(F.col("vec_id").alias("vid"), "label"), edges)


def reply_graph(spark: SparkSession, folder: str) -> PropertyGraph:
    """Turns of conversations, each leading to the next; the role of the turn on the edge and on the vertex."""
    t = load_table(spark, folder, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("vid"), "role", "turn")
    edges = t.select(F.col("vid").alias("src"), (F.col("vid") + 1).alias("dst"), "role").join(t.select(F.col("vid").alias("dst")), "dst", "left_semi")
    return PropertyGraph(t, edges.withColumn("eid", F.col("src")))


def link_graph(spark: SparkSession, folder: str) -> DataFrame:
    """(host, target, n_links) from the pages' markup."""
    p = load_table(spark, folder, "pages")
    links = p.select(F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("target"))
    return links.groupBy("host", "target").agg(F.count("*").alias("n_links"))


def document_graph(spark: SparkSession, folder: str) -> PropertyGraph:
    """Documents; an edge from the first of each set of equal texts to the others. quality and toxic are missing where there is no label."""
    d = load_table(spark, folder, "documents")
    labels = load_table(spark, folder, "labels").select("doc_id", (F.col("quality") == 1).alias("quality"), (F.col("toxic") == 1).alias("toxic"))
    vertices = d.select(F.col("doc_id").alias("vid"), "lang", "n_chars").join(labels.withColumnRenamed("doc_id", "vid"), "vid", "left")
    keyed = d.select("doc_id", F.sha2("text", 256).alias("h"))
    first = keyed.groupBy("h").agg(F.min("doc_id").alias("src"))
    edges = keyed.join(first, "h").where("src < doc_id").select("src", F.col("doc_id").alias("dst"), F.col("doc_id").alias("eid"))
    return PropertyGraph(vertices, edges)


def overflow_graph(spark: SparkSession, folder: str) -> PropertyGraph:
    """The transfer graph with value and k in the overflow map instead of columns."""
    g = transfer_graph(spark, folder)
    extra = typed_map({"value": F.col("value"), "k": F.col("k")}, {"value": "d", "k": "l"})
    return PropertyGraph(g.vertices, g.edges.select("eid", "src", "dst", "type", extra.alias("extra")))


#: Ranges that pairs are ranked in, each apart.
RANGES = 1000


#: Batch sizes of the continuous workload at each scale.
def batch_size(n_events: int) -> int:
    return 40 if n_events <= 2_000 else 400 if n_events <= 20_000 else 1000


def first_pairs(graph: PropertyGraph) -> DataFrame:
    """Distinct pairs with the smallest event id and its group."""
    return graph.edges.groupBy("src", "dst").agg(F.min(F.struct("eid", "grp")).alias("e")).select("src", "dst", "e.eid", "e.grp")


def loaded_and_batches(pairs: DataFrame) -> DataFrame:
    """pairs with `loaded` and `rank` in its side, from 1: a fixed pseudo-random order."""
    from pyspark.sql import Window

    place = (F.col("eid") * 7919 + 13) % 1000003
    side = pairs.withColumn("loaded", (F.col("eid") * 19) % 100 < 20).withColumn("_range", F.expr(f"CAST((eid * 7919 + 13) % 1000003 div {1000003 // RANGES + 1} AS INT)"))
    sizes = side.groupBy("loaded", "_range").agg(F.count("*").alias("n"))  # RANGES rows a side at most
    before = sizes.select("loaded", "_range", (F.sum("n").over(Window.partitionBy("loaded").orderBy("_range")) - F.col("n")).alias("_before"))
    inside = F.row_number().over(Window.partitionBy("loaded", "_range").orderBy(place, "eid"))
    return side.withColumn("_in", inside).join(F.broadcast(before), ["loaded", "_range"]).withColumn("rank", (F.col("_before") + F.col("_in")).cast("int")).drop("_range", "_in", "_before")


def batch(ranked: DataFrame, t: int, size: int) -> DataFrame:
    """Updates of batch t (from 1): three quarters insertions of pending edges, one quarter deletions of loaded ones."""
    plus, minus = size * 3 // 4, size // 4
    share = F.when(F.col("loaded"), minus).otherwise(plus)
    mine = ranked.where((F.col("rank") > (t - 1) * share) & (F.col("rank") <= t * share))
    op = F.when(F.col("loaded"), "-").otherwise("+")
    return mine.select(F.col("eid").alias("op_seq"), op.alias("op"), "src", "dst", "eid", "grp")


def current_before(ranked: DataFrame, t: int, size: int) -> DataFrame:
    """Edges right before batch t."""
    plus, minus = size * 3 // 4, size // 4
    here = (F.col("loaded") & (F.col("rank") > (t - 1) * minus)) | (~F.col("loaded") & (F.col("rank") <= (t - 1) * plus))
    return ranked.where(here).select("src", "dst", "eid", "grp")
