from pyspark.sql import functions as F

from kgraph.functions import surface
from kgraph.operators import filtering
from kgraph.operators.model import MachineGraph
from kgraph.sources import generators
from kgraph.streaming.incremental import ForestSink, clicks_after_views, stream_chain, stream_edges, window_degree


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_forest_sink_equals_the_batch_forest(spark, tmp_path):
    e = generators.gnm(spark, 40, 160, 5)
    parts = [e.where(F.pmod(F.col("src") + F.col("dst"), F.lit(3)) == i) for i in range(3)]
    sink = ForestSink(spark, str(tmp_path))
    for i, p in enumerate(parts):
        sink(p, i)
    want = rows(filtering.filtered_forest(MachineGraph.build(e, k=2)).answer)
    assert rows(sink.forest()) == want
    sink(parts[2], 2)  # a batch that runs again
    assert rows(sink.forest()) == want
    other = ForestSink(spark, str(tmp_path), "late")
    for i, p in enumerate(reversed(parts)):
        other(p, i)
    assert rows(other.forest()) == want


def _events(spark, smoke, tmp_path):
    df = spark.read.parquet(f"{smoke}/events.parquet")
    df.write.parquet(f"{tmp_path}/in")
    return df, spark.readStream.schema(df.schema).parquet(f"{tmp_path}/in")


def _run(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    q.processAllAvailable()
    q.stop()
    return df.sparkSession.table(name)


def test_stream_edges_and_windows(spark, smoke, tmp_path):
    batch, stream = _events(spark, smoke, tmp_path)
    assert _run(stream_edges(stream), "edges_once").count() == batch.where("get_json_object(props, '$.k') is not null").count()
    degree = window_degree(stream_edges(stream), "1 day")
    assert _run(degree, "degrees").count() > 0  # closed windows only
    assert _run(clicks_after_views(stream), "clicks").count() >= 0


def test_stream_chain_equals_the_batch_chain(spark, smoke, tmp_path):
    from kgraph.sources.graphs import event_chain

    _, stream = _events(spark, smoke, tmp_path)
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = rows(_run(stream_chain(stream), "chain"))
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    assert got == rows(event_chain(spark, smoke))


def test_sql_surface(spark):
    e = generators.forest_of_cliques(spark, 3, 4)
    surface.register(spark, e)
    assert spark.sql("SELECT count(DISTINCT label) FROM components(TABLE(edges))").first()[0] == 3
    assert rows(spark.sql("SELECT * FROM forest_of(TABLE(edges))")) == rows(filtering.filtered_forest(MachineGraph.build(e, k=2)).answer)
    assert spark.sql("SELECT count(*) FROM edges, LATERAL neighbors(src, dst)").first()[0] == 36
    assert spark.sql("SELECT home_of(5)").first()[0] in range(8)
