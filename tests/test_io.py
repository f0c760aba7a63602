"""Readers, writers, drawings and streams."""

from conftest import SF
from flowlens import critical, histogram, sankey, streaming, workflows
from flowlens.sources import sinks, trace
from flowlens.sources.syscall_log import SyscallLogSource
from pyspark.sql import functions as F


def test_syscall_log(spark, tmp_path):
    from flowlens.plans import ship

    ship(spark)
    log = tmp_path / "log.tsv"
    log.write_text("r\th\tt\t1000\t1\topen\tf\t-\nr\th\tt\t2000\t2\tread\t-\t10\nbroken line\n")
    spark.dataSource.register(SyscallLogSource)
    got = spark.read.format("syscall_log").load(str(log)).orderBy("seq").collect()
    assert [(r["op"], r["file"], r["amount"]) for r in got] == [("open", "f", None), ("read", None, 10)]


def test_trace_csv_keeps_bad_lines(spark, tmp_path):
    (tmp_path / "a.csv").write_text("run_id,handle,task,ts,seq,op,file,amount,whence,latency_us\nr,h,t,2024-01-01 00:00:00,1,open,f,,set,\nr,h,t,2024-01-01 00:00:01,x,read,,5,set,\n")
    rows = trace(spark, str(tmp_path / "a.csv")).collect()
    assert len(rows) == 2 and sum(r["_bad"] is not None for r in rows) == 1


def test_written_histogram_prunes(spark, tmp_path):
    hist = histogram.build(workflows.physmc_access(spark, SF).filter("file < 'p11'"), 65536)
    sinks.write_hist(hist, str(tmp_path / "h"))
    back = spark.read.parquet(str(tmp_path / "h"))
    assert back.count() == hist.count() and back.filter("loc_bucket = 0").count() < hist.count() / 4


def test_graph_and_drawing(spark, tmp_path):
    e = workflows.seismic(spark, SF)
    d = critical.distances(critical.weighted(e))
    sinks.write_graph(e, d, str(tmp_path / "g"))
    assert spark.read.parquet(str(tmp_path / "g")).count() == 41
    nodes, links = sankey.layout(e, critical.path(critical.weighted(e)))
    svg = sankey.to_svg(nodes, links)
    assert svg.count("<rect") == 42 and svg.count("<path") == 41 and "purple" in svg


def test_stream_merges_like_batch(spark, tmp_path):
    ops = workflows.trace_ops(spark, SF)
    ops.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(ops.schema).parquet(str(tmp_path / "in"))
    q = streaming.resolve_stream(stream).writeStream.foreachBatch(streaming.merge_histogram(str(tmp_path / "out"))).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    from flowlens import handles

    acc = handles.resolve(ops).withColumn("block", F.expr("off div 4096"))
    want = {tuple(r) for r in acc.groupBy("task", "file", "op", "block").agg(F.count(F.lit(1)), F.sum("len")).collect()}
    assert {tuple(r) for r in streaming.merged(spark, str(tmp_path / "out")).select("task", "file", "op", "block", "n_ops", "bytes").collect()} == want


def test_late_rows(spark):
    ops = workflows.trace_ops(spark, SF).withColumn("ts", F.when(F.col("seq") % 97 == 0, F.col("ts") - F.expr("interval 3 days")).otherwise(F.col("ts")))
    late = streaming.late_report(ops, "1 day")
    assert late.agg(F.sum("n_late")).first()[0] > 0
