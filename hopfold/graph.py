"""Property graphs as two DataFrames, and the graphs built from the given tables."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager
from contextvars import ContextVar
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopfold.sources.tables import table
from hopfold.staging import stage

CUSTOMER, PART, SUPPLIER, NATION = 0, 1, 2, 3
TYPES = 4


def etype(src: int, dst: int) -> int:
    """Edge type of a typed pair."""
    return src * TYPES + dst


@dataclass
class PropertyGraph:
    """vertices (vid, vtype), edges (src, dst, etype, weight), features (vid, x) of one width."""

    vertices: DataFrame
    edges: DataFrame
    features: DataFrame | None = None
    width: int = 0
    #: No (src, dst, etype) comes twice.
    distinct_edges: bool = False
    #: Every edge has its opposite, of the type of the turned pair.
    both_ways: bool = False

    def with_features(self, features: DataFrame, width: int) -> PropertyGraph:
        return replace(self, features=features, width=width)


def _vid(key: str, kind: int):
    return F.col(key).cast("long") * TYPES + kind


def shop_pairs(spark: SparkSession, d: str, min_quantity: float | None = 45) -> DataFrame:
    """(c, p, s) vertex ids of order lines; the quantity filter reaches the file scan."""
    lines = table(spark, d, "lineitem")
    if min_quantity is not None:
        lines = lines.where(F.col("l_quantity") >= min_quantity)
    lines = lines.select("l_orderkey", "l_partkey", "l_suppkey")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(_vid("o_custkey", CUSTOMER).alias("c"), _vid("l_partkey", PART).alias("p"), _vid("l_suppkey", SUPPLIER).alias("s"))


def _both(pairs: DataFrame, a: str, b: str, ta: int, tb: int, staged: bool = False) -> DataFrame:
    one = pairs.select(F.col(a).alias("src"), F.col(b).alias("dst")).distinct()
    if staged:
        one = stage(one, "edges")
    ahead = one.select("src", "dst", F.lit(etype(ta, tb)).alias("etype"), F.lit(1.0).alias("weight"))
    back = one.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(etype(tb, ta)).alias("etype"), F.lit(1.0).alias("weight"))
    return ahead.unionByName(back)


def shop_vertices(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "customer").select(_vid("c_custkey", CUSTOMER).alias("vid"), F.lit(CUSTOMER).alias("vtype"))
    p = table(spark, d, "part").select(_vid("p_partkey", PART).alias("vid"), F.lit(PART).alias("vtype"))
    s = table(spark, d, "supplier").select(_vid("s_suppkey", SUPPLIER).alias("vid"), F.lit(SUPPLIER).alias("vtype"))
    return c.unionByName(p).unionByName(s)


def code(col: str, n: int):
    """A small whole number of a text value."""
    return F.conv(F.substring(F.md5(F.col(col).cast("binary")), 1, 6), 16, 10).cast("long") % n


def shop_raw_features(spark: SparkSession, d: str) -> DataFrame:
    """(vid, x): four whole-number features of every customer, part and supplier."""
    orders = table(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n"))
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    cust = table(spark, d, "customer").join(orders, "c_custkey", "left").select(_vid("c_custkey", CUSTOMER).alias("vid"), F.array(cents("c_acctbal"), F.col("c_nationkey").cast("long"), code("c_mktsegment", 97), F.coalesce("n", F.lit(0)).cast("long")).alias("x"))
    part = table(spark, d, "part").select(_vid("p_partkey", PART).alias("vid"), F.array(cents("p_retailprice"), F.col("p_size").cast("long"), code("p_brand", 97), code("p_type", 97)).alias("x"))
    offered = table(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("s_suppkey")).agg(F.count_distinct("l_partkey").alias("n"))
    supp = table(spark, d, "supplier").join(offered, "s_suppkey", "left").select(_vid("s_suppkey", SUPPLIER).alias("vid"), F.array(cents("s_acctbal"), F.col("s_nationkey").cast("long"), F.coalesce("n", F.lit(0)).cast("long"), F.lit(0).cast("long")).alias("x"))
    return cust.unionByName(part).unionByName(supp)


def bounded(features: DataFrame, below: int = 97) -> DataFrame:
    """Features modulo a small number, as doubles: sums over two layers stay exact."""
    return features.select("vid", F.transform("x", lambda v: F.pmod(v, F.lit(below)).cast("double")).alias("x"))


def shop(spark: SparkSession, d: str, min_quantity: float | None = None, staged: bool = False) -> PropertyGraph:
    """Customers, parts and suppliers, joined where they meet in an order line; ``staged`` reads the lines and makes the edges of each pair of types once, for both ways."""
    pairs = shop_pairs(spark, d, min_quantity)
    if staged:
        pairs = stage(pairs, "pairs")
    edges = _both(pairs, "c", "p", CUSTOMER, PART, staged).unionByName(_both(pairs, "c", "s", CUSTOMER, SUPPLIER, staged)).unionByName(_both(pairs, "p", "s", PART, SUPPLIER, staged))
    return PropertyGraph(shop_vertices(spark, d), edges, bounded(shop_raw_features(spark, d)), 4, distinct_edges=True, both_ways=True)


#: Whether queries on the thin graph get the whole one for now.
_WHOLE: ContextVar[bool] = ContextVar("whole_shop", default=False)


@contextmanager
def whole_shop() -> Iterator[None]:
    """Inside, ``shop_thin`` is ``shop``: every order line stays."""
    token = _WHOLE.set(True)
    try:
        yield
    finally:
        _WHOLE.reset(token)


def is_whole() -> bool:
    return _WHOLE.get()


def shop_thin(spark: SparkSession, d: str, staged: bool = False) -> PropertyGraph:
    """The shop graph of order lines of a quantity of 45 and more (about an eighth of all)."""
    return shop(spark, d, None if is_whole() else 45, staged)


def part_types(spark: SparkSession, d: str) -> DataFrame:
    """(vid, label): parts and the place of their type among all types (a handful)."""
    p = table(spark, d, "part")
    names = [r["p_type"] for r in p.select("p_type").distinct().orderBy("p_type").collect()]
    return p.select(_vid("p_partkey", PART).alias("vid"), (F.array_position(F.array(*map(F.lit, names)), F.col("p_type")) - 1).cast("long").alias("label"))


def cobuy(spark: SparkSession, d: str) -> PropertyGraph:
    """Parts that were bought in one order, both ways."""
    lines = table(spark, d, "lineitem").select("l_orderkey", _vid("l_partkey", PART).alias("p"))
    pairs = lines.join(lines.withColumnRenamed("p", "q"), "l_orderkey").where("p <> q").select(F.col("p").alias("src"), F.col("q").alias("dst")).distinct()
    edges = pairs.select("src", "dst", F.lit(etype(PART, PART)).alias("etype"), F.lit(1.0).alias("weight"))
    vertices = table(spark, d, "part").select(_vid("p_partkey", PART).alias("vid"), F.lit(PART).alias("vtype"))
    return PropertyGraph(vertices, edges, bounded(shop_raw_features(spark, d)).where(F.col("vid") % TYPES == PART), 4)


def bipartite(spark: SparkSession, d: str) -> PropertyGraph:
    """Customers and suppliers only; a few suppliers are hubs."""
    g = shop(spark, d)
    keep = [etype(CUSTOMER, SUPPLIER), etype(SUPPLIER, CUSTOMER)]
    edges = _both(shop_pairs(spark, d, None), "c", "s", CUSTOMER, SUPPLIER).where(F.col("etype").isin(*keep))
    return PropertyGraph(g.vertices.where(F.col("vtype") != PART), edges, g.features.where(F.col("vid") % TYPES != PART), 4)


def nation_trade(spark: SparkSession, d: str) -> PropertyGraph:
    """Nations; an edge from the customer's to the supplier's nation, weighted by whole extended prices."""
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey", F.round("l_extendedprice").cast("long").alias("w"))
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    cust = table(spark, d, "customer").select("c_custkey", "c_nationkey")
    supp = table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    flow = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(cust, F.col("o_custkey") == F.col("c_custkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    edges = flow.groupBy(_vid("c_nationkey", NATION).alias("src"), _vid("s_nationkey", NATION).alias("dst")).agg(F.sum("w").cast("double").alias("weight"))
    edges = edges.select("src", "dst", F.lit(etype(NATION, NATION)).alias("etype"), "weight")
    vertices = table(spark, d, "nation").select(_vid("n_nationkey", NATION).alias("vid"), F.lit(NATION).alias("vtype"))
    x = table(spark, d, "nation").select(_vid("n_nationkey", NATION).alias("vid"), F.array(F.col("n_nationkey").cast("long"), F.col("n_regionkey").cast("long"), F.length("n_name").cast("long"), F.lit(1).cast("long")).alias("x"))
    return PropertyGraph(vertices, edges, bounded(x), 4)


def embedding_vectors(spark: SparkSession, d: str) -> DataFrame:
    """(vid, x, label): 64 doubles each."""
    return table(spark, d, "embeddings").select(F.col("vec_id").cast("long").alias("vid"), F.transform("embedding", lambda v: v.cast("double")).alias("x"), F.col("label").cast("long").alias("label"))


def knn(spark: SparkSession, d: str, k: int = 10) -> PropertyGraph:
    """Cosine nearest neighbours. The vectors are the stated query set, compared in blocks of normed matrices."""
    from hopfold.operators.nearest import nearest

    v = embedding_vectors(spark, d)
    edges = nearest(v, v, k).select(F.col("other").alias("src"), F.col("vid").alias("dst"), F.lit(0).alias("etype"), F.col("score").alias("weight"))
    return PropertyGraph(v.select("vid", F.lit(0).alias("vtype")), edges, v.select("vid", "x"), 64)


def _key(text, kind: int):
    """A vertex id from a text: 48 bits of its hash."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 12), 16, 10).cast("long") * TYPES + kind


def _linked(pairs: DataFrame, own: DataFrame, tb: int) -> tuple[DataFrame, DataFrame]:
    """Edges both ways of (a, b) pairs from type 0 to type ``tb``, and the vertices of both ends."""
    pairs = pairs.distinct()
    ends = own.select(F.col("a").alias("vid"), F.lit(0).alias("vtype")).unionByName(pairs.select(F.col("b").alias("vid"), F.lit(tb).alias("vtype"))).distinct()
    return _both(pairs, "a", "b", 0, tb), ends


def _counted(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Four features of a vertex: in-degree, its type, and two small codes of its id."""
    deg = edges.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("n"))
    x = F.array(F.coalesce("n", F.lit(0)).cast("long"), F.col("vtype").cast("long"), F.pmod("vid", F.lit(89)), F.pmod("vid", F.lit(83)))
    return bounded(vertices.join(deg, "vid", "left").select("vid", x.alias("x")))


def doc_typed(spark: SparkSession, d: str) -> PropertyGraph:
    """Documents (type 0) joined to their source (1) and their language (2); sources are hubs."""
    docs = table(spark, d, "documents").where("doc_id is not null").select(_vid("doc_id", 0).alias("a"), "source", "lang")
    by_source, v1 = _linked(docs.where("source is not null").select("a", _key(F.concat(F.lit("s:"), "source"), 1).alias("b")), docs, 1)
    by_lang, v2 = _linked(docs.where("lang is not null").select("a", _key(F.concat(F.lit("l:"), "lang"), 2).alias("b")), docs, 2)
    edges, vertices = by_source.unionByName(by_lang), v1.unionByName(v2).distinct()
    return PropertyGraph(vertices, edges, _counted(vertices, edges), 4)


def live(spark: SparkSession, d: str) -> PropertyGraph:
    """Users (type 0) joined to the event type and hour (1) they acted in: those who meet share a vertex, and no pair is listed."""
    e = table(spark, d, "events").select(_vid("user_id", 0).alias("a"), _key(F.concat_ws("@", "event_type", F.date_format(F.col("ts").cast("timestamp_ntz"), "yyyy-MM-dd HH")), 1).alias("b"))
    edges, vertices = _linked(e, e, 1)
    return PropertyGraph(vertices, edges, _counted(vertices, edges), 4)


def host(spark: SparkSession, d: str) -> PropertyGraph:
    """Pages (type 0) joined to the host of their url (1)."""
    p = table(spark, d, "pages").select(_vid("page_id", 0).alias("a"), F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"))
    edges, vertices = _linked(p.where("host <> ''").select("a", _key(F.col("host"), 1).alias("b")), p, 1)
    return PropertyGraph(vertices, edges, _counted(vertices, edges), 4)


def turn_chain(spark: SparkSession, d: str) -> PropertyGraph:
    """Conversation turns joined to the turn before and after; ids are rank of conversation * 16 + turn."""
    t = table(spark, d, "conversations")
    ids = t.select("conv_id").distinct().select("conv_id", F.dense_rank().over(_over("conv_id")).cast("long").alias("c")) if dict(t.dtypes)["conv_id"] == "string" else None
    keyed = (t.join(ids, "conv_id") if ids is not None else t.withColumn("c", F.col("conv_id").cast("long"))).select((F.col("c") * 16 + F.col("turn")).alias("vid"), "c", "turn", F.length("text").cast("long").alias("n"))
    a = keyed.select(F.col("vid").alias("src"), "c", "turn")
    b = keyed.select(F.col("vid").alias("dst"), "c", (F.col("turn") - 1).alias("turn"))
    one = a.join(b, ["c", "turn"]).select("src", "dst")
    edges = one.unionByName(one.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).select("src", "dst", F.lit(0).alias("etype"), F.lit(1.0).alias("weight"))
    x = keyed.select("vid", F.array(F.col("n"), F.col("turn").cast("long")).alias("x"))
    return PropertyGraph(keyed.select("vid", F.lit(0).alias("vtype")), edges, bounded(x), 2)


def _over(col: str):
    from pyspark.sql import Window

    return Window.orderBy(col)


def toy(spark: SparkSession) -> PropertyGraph:
    """Nine vertices of four types, made to fit every fact of the worked examples (vectors of width 20, all ones times the id)."""
    names = "ABCDEFGHI"
    types = dict.fromkeys("ABGI", 0) | dict.fromkeys("DE", 1) | dict.fromkeys("FH", 2) | {"C": 3}
    pairs = "AD AE AF AH BD GF GH ID DC FD FE HD HE".split()
    ids = {n: k for k, n in enumerate(names)}
    v = spark.createDataFrame([(ids[n], types[n]) for n in names], "vid long, vtype int")
    rows = [(ids[a], ids[b], etype(types[a], types[b]), 1.0) for p in pairs for a, b in (p, p[::-1])]
    e = spark.createDataFrame(rows, "src long, dst long, etype int, weight double")
    x = v.select("vid", F.array_repeat(F.col("vid").cast("double"), 20).alias("x"))
    return PropertyGraph(v, e, x, 20)


