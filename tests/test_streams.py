from pyspark.sql import functions as F

from typednet import workload
from typednet.methods.search import run
from typednet.network import expand
from typednet.sources import catalog
from typednet.streaming.upkeep import MatchUpkeep, windowed_edges


def test_streamed_deltas_make_the_batch_result(spark, tiny, tmp_path):
    line = spark.read.parquet(f"{tiny}/lineitem.parquet").select("l_orderkey", "l_partkey", "l_suppkey").where("l_orderkey < 300")
    for k in range(3):
        line.where(F.col("l_orderkey") % 3 == k).coalesce(1).write.parquet(f"{tmp_path}/in/{k}")
    stream = spark.readStream.schema(line.schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    p = workload.pattern("triangle")
    keep = MatchUpkeep(spark, p, f"{tmp_path}/out", {"order_part": ("l_orderkey", "l_partkey"), "order_supp": ("l_orderkey", "l_suppkey"), "part_supp": ("l_partkey", "l_suppkey")})
    q = stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination(240)
    got = sorted(map(tuple, spark.read.parquet(f"{tmp_path}/out/matches").select(*p.roles).collect()))
    net = catalog.load(spark, tiny, "retail", workload.relations_of("triangle"))
    cut = {"order_part": ("l_orderkey", "l_partkey"), "order_supp": ("l_orderkey", "l_suppkey"), "part_supp": ("l_partkey", "l_suppkey")}
    from typednet.network import TypedNetwork

    net = TypedNetwork(net.schema, {n: line.select(F.col(a).alias("src"), F.col(b).alias("dst")).distinct() for n, (a, b) in cut.items()})
    assert got == sorted(map(tuple, run(expand(net, p), "flat_join").select(*p.roles).collect()))


def test_windowed_stream(spark, tiny, tmp_path):
    ev = spark.read.parquet(f"{tiny}/events.parquet")
    ev.orderBy("ts").coalesce(1).write.parquet(f"{tmp_path}/ev")
    stream = spark.readStream.schema(ev.schema).parquet(f"{tmp_path}/ev")
    q = windowed_edges(stream).writeStream.outputMode("complete").format("memory").queryName("win_edges").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.sql("select sum(mult) from win_edges").first()[0] == ev.count()
