"""The typed networks over the given tables, the toy network, and their SQL for DuckDB."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..network import TypedNetwork
from ..schema import NetworkSchema, RelationType, VertexType

# Relation -> (source type, target type, defining SQL, are its rows distinct already).
RETAIL = {
    "order_customer": ("order", "customer", "select o_orderkey as src, o_custkey as dst from orders", True),
    "order_part": ("order", "part", "select distinct l_orderkey as src, l_partkey as dst from lineitem", True),
    "order_supp": ("order", "supplier", "select distinct l_orderkey as src, l_suppkey as dst from lineitem", True),
    "part_supp": ("part", "supplier", "select distinct l_partkey as src, l_suppkey as dst from lineitem", True),
    "cust_nation": ("customer", "nation", "select c_custkey as src, cast(c_nationkey as bigint) as dst from customer", True),
    "supp_nation": ("supplier", "nation", "select s_suppkey as src, cast(s_nationkey as bigint) as dst from supplier", True),
    "nation_region": ("nation", "region", "select cast(n_nationkey as bigint) as src, cast(n_regionkey as bigint) as dst from nation", True),
    "part_brand": ("part", "brand", "select p_partkey as src, p_brand as dst from part", True),
    "part_type": ("part", "ptype", "select p_partkey as src, p_type as dst from part", True),
    "part_size": ("part", "psize", "select p_partkey as src, cast(p_size as bigint) as dst from part", True),
    "cust_segment": ("customer", "segment", "select c_custkey as src, c_mktsegment as dst from customer", True),
    "order_priority": ("order", "priority", "select o_orderkey as src, o_orderpriority as dst from orders", True),
    "order_status": ("order", "status", "select o_orderkey as src, o_orderstatus as dst from orders", True),
}
ACTIVITY = {
    "user_event": ("user", "event", "select distinct user_id as src, event_type as dst from events", True),
    "user_day": ("user", "day", "select distinct user_id as src, cast(cast(ts as date) as varchar(10)) as dst from events", True),
    "user_customer": ("user", "customer", "select distinct user_id as src, user_id as dst from events", True),
}
CORPUS = {
    "doc_lang": ("doc", "lang", "select doc_id as src, lang as dst from documents", True),
    "doc_source": ("doc", "source", "select doc_id as src, source as dst from documents", True),
    "doc_quality": ("doc", "quality", "select distinct doc_id as src, cast(quality as bigint) as dst from labels", True),
    "doc_toxic": ("doc", "toxic", "select distinct doc_id as src, cast(toxic as bigint) as dst from labels", True),
}
TALK = {"conv_speaker": ("conv", "speaker", "select distinct conv_id as src, role as dst from conversations", True)}
SLICE = "l_returnflag = 'R' and l_shipdate >= timestamp '1996-01-01 00:00:00' and l_shipdate < timestamp '1996-07-01 00:00:00'"
RETAIL_SLICE = RETAIL | {
    "order_part": ("order", "part", f"select distinct l_orderkey as src, l_partkey as dst from lineitem where {SLICE}", True),
    "order_supp": ("order", "supplier", f"select distinct l_orderkey as src, l_suppkey as dst from lineitem where {SLICE}", True),
}
NETWORKS = {"retail": RETAIL, "retail_slice": RETAIL_SLICE, "activity": ACTIVITY, "corpus": CORPUS, "talk": TALK}
STRING_TYPES = {"brand", "ptype", "segment", "priority", "status", "event", "day", "lang", "source", "speaker", "host", "plang", "target"}
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "benchmark", "pages", "conversations", "embeddings"]


def schema_of(spec: dict) -> NetworkSchema:
    types = dict.fromkeys(t for a, b, *_ in spec.values() for t in (a, b))
    return NetworkSchema(tuple(VertexType(t, "string" if t in STRING_TYPES else "bigint") for t in types), tuple(RelationType(n, a, b) for n, (a, b, *_) in spec.items()))


def load(spark: SparkSession, sf_dir: str, network: str = "retail", only=None, distinct: bool = True) -> TypedNetwork:
    """Read the tables that the relations need; only their two columns reach the scans.

    distinct=False leaves repeated edges in, and their shuffle out: for the array kernels, which drop them.
    """
    spec = {n: x for n, x in NETWORKS[network].items() if only is None or n in only}
    return TypedNetwork(schema_of(spec).with_reverses(), {n: _relation(spark, sf_dir, x[2] if distinct else x[2].replace("select distinct ", "select ")) for n, x in spec.items()})


def _relation(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    name = sql.split(" from ")[1].split()[0]
    view = f"typed_source_{abs(hash((sf_dir, name))) % 10**12}"
    spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(view)
    text = sql.replace(f" from {name}", f" from {view}").replace("timestamp '", "timestamp_ntz '").replace("varchar(10)", "string")
    return spark.sql(text)


def oracle_relations(network: str) -> dict[str, str]:
    return {n: x[2] for n, x in NETWORKS[network].items()}


def web(spark: SparkSession, sf_dir: str) -> TypedNetwork:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    host = F.parse_url(F.col("url"), F.lit("HOST"))
    lang = F.regexp_extract("html", '<html lang="([^"]*)"', 1)
    paths = F.regexp_extract_all("html", F.lit('<a href="([^"]*)"'), F.lit(1))
    spec = {"page_host": ("page", "host"), "page_lang": ("page", "plang"), "page_target": ("page", "target")}
    schema = NetworkSchema((VertexType("page"), VertexType("host", "string"), VertexType("plang", "string"), VertexType("target", "string")), tuple(RelationType(n, a, b) for n, (a, b) in spec.items()))
    return TypedNetwork.from_relations(schema, {"page_host": pages.select("page_id", host.alias("h")), "page_lang": pages.select("page_id", lang.alias("l")), "page_target": pages.select("page_id", F.explode(paths).alias("t"))})


def doc_bench(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst): the document holds the benchmark item word for word; the items are a stated query set."""
    docs, items = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    return docs.select("doc_id", "text").join(F.broadcast(items.select("item_id", F.col("text").alias("item"))), F.contains("text", "item")).select(F.col("doc_id").alias("src"), F.col("item_id").alias("dst")).distinct()


def vector(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 2000) -> TypedNetwork:
    """Vectors with their label and their k nearest by cosine, found against blocks of all vectors."""
    import numpy as np
    import pyarrow as pa

    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label")
    cells = max(1, math.ceil(rows.count() / block))
    own = F.pmod(F.xxhash64("vec_id"), F.lit(cells))
    base = rows.select("vec_id", "embedding", own.alias("own"), F.explode(F.sequence(F.lit(0), F.lit(cells - 1))).alias("other"))
    # every pair of blocks meets in one cell: queries of one block, candidates of the other
    pairs = base.select(F.col("own").alias("q"), F.col("other").cast("long").alias("c"), F.lit(True).alias("asks"), "vec_id", "embedding").union(
        base.select(F.col("other").cast("long"), F.col("own"), F.lit(False), "vec_id", "embedding")
    )

    def unit(table):
        x = np.array(table.column("embedding").to_pylist(), np.float64).reshape(table.num_rows, -1)
        return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)

    def near(t: pa.Table) -> pa.Table:
        asks = np.asarray(t.column("asks"))
        left, right = t.filter(pa.array(asks)), t.filter(pa.array(~asks))
        src, dst, sims = [], [], []
        if left.num_rows and right.num_rows:
            x, y, a, b = unit(left), unit(right), left.column("vec_id").to_numpy(), right.column("vec_id").to_numpy()
            sim = np.where(a[:, None] == b[None, :], -2, x @ y.T)
            best = np.argsort(-sim, axis=1, kind="stable")[:, :k]
            src, dst, sims = np.repeat(a, best.shape[1]), b[best].ravel(), np.take_along_axis(sim, best, 1).ravel()
        return pa.table({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64()), "sim": pa.array(sims, pa.float64())})

    top = pairs.groupBy("q", "c").applyInArrow(near, "src long, dst long, sim double").where("sim > -2")
    rank = F.row_number().over(W.partitionBy("src").orderBy(F.col("sim").desc(), "dst"))
    nearest = top.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst")
    schema = NetworkSchema((VertexType("vector"), VertexType("label")), (RelationType("vec_label", "vector", "label"), RelationType("vec_near", "vector", "vector")))
    return TypedNetwork.from_relations(schema, {"vec_label": rows.select("vec_id", F.col("label").cast("long").alias("l")), "vec_near": nearest})


def clique_network(edges: DataFrame, k: int):
    """Copies of one vertex set, a relation per pair of copies, and the pattern of all pairs."""
    from ..pattern import RolePattern

    both = edges.select(F.col(edges.columns[0]).alias("src"), F.col(edges.columns[1]).alias("dst"))
    both = both.union(both.select(F.col("dst"), F.col("src"))).where("src <> dst").distinct()
    pairs = [(i, j) for i in range(1, k + 1) for j in range(i + 1, k + 1)]
    schema = NetworkSchema(tuple(VertexType(f"copy{i}") for i in range(1, k + 1)), tuple(RelationType(f"pair_{i}_{j}", f"copy{i}", f"copy{j}") for i, j in pairs))
    net = TypedNetwork(schema, {f"pair_{i}_{j}": both for i, j in pairs})
    return net, RolePattern.from_edges([(f"pair_{i}_{j}", f"copy{i}_1", f"copy{j}_1") for i, j in pairs])


def shared_order_suppliers(net: TypedNetwork, least: int) -> DataFrame:
    """Pairs of suppliers that share at least so many orders."""
    a = net.edges("order_supp").select("src", F.col("dst").alias("x"))
    b = net.edges("order_supp").select("src", F.col("dst").alias("y"))
    return a.join(b, "src").where("x < y").groupBy("x", "y").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("x", "y")


def toy(spark: SparkSession) -> TypedNetwork:
    # A small bibliography.
    pairs = {
        "writes": [("a3", "r1"), ("a3", "r2"), ("a4", "q")],
        "venue": [("r1", "v"), ("r2", "w"), ("q", "v")],
        "topic": [("r1", "t1"), ("r2", "t2"), ("q", "t1"), ("q", "t2")],
    }
    ends = {"writes": ("author", "paper"), "venue": ("paper", "venue"), "topic": ("paper", "topic")}
    schema = NetworkSchema(tuple(VertexType(t, "string") for t in ("author", "paper", "venue", "topic")), tuple(RelationType(n, *e) for n, e in ends.items()))
    return TypedNetwork.from_relations(schema, {n: spark.createDataFrame(p, "src string, dst string") for n, p in pairs.items()})


def rich(net: TypedNetwork, relation: str, key: DataFrame) -> TypedNetwork:
    """A richer schema without new data: one relation split by a small attribute of its source vertices.

    key: DataFrame(src, part) with few distinct parts; their names are read to the driver.
    """
    rel = net.schema.relation(relation)
    parts = sorted(r[0] for r in key.select("part").distinct().collect())
    tagged = net.edges(relation).join(key, "src")
    own = {n: df for n, df in net.relations.items() if n != relation}
    names = {f"{relation}__{i}": p for i, p in enumerate(parts)}
    own |= {n: tagged.where(F.col("part") == p).select("src", "dst") for n, p in names.items()}
    schema = NetworkSchema(net.schema.vertex_types, tuple(net.schema.relation(n) for n in net.relations if n != relation) + tuple(RelationType(n, rel.src, rel.dst) for n in names))
    return TypedNetwork(schema.with_reverses(), own)


def read_long(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """edges_long(relation, src, dst) from Parquet, CSV or JSON."""
    reader = spark.read.options(**options)
    return reader.parquet(path) if fmt == "parquet" else reader.schema("relation string, src string, dst string").format(fmt).load(path)


def write_long(net: TypedNetwork, path: str) -> None:
    """One table partitioned by relation: a pattern reads its own relations only."""
    net.edges_long().write.partitionBy("relation").parquet(path)


def write_bucketed(net: TypedNetwork, relation: str, buckets: int, prefix: str = "edges") -> None:
    """Edge tables bucketed by either end, for joins without a shuffle."""
    for col in ("src", "dst"):
        net.edges(relation).write.bucketBy(buckets, col).sortBy(col).mode("overwrite").saveAsTable(f"{prefix}_{relation}_by_{col}")


