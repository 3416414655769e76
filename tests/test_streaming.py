"""Micro-batches give what one batch gives; resends are dropped; statistics obey the watermark."""

from pyspark.sql import functions as F

from pathsieve import book
from pathsieve.index import build as ix
from pathsieve.match.filter import filter_docs
from pathsieve.shred import markup
from pathsieve.sources.documents import ReplaySource, arrivals, split_well_formed
from pathsieve.streaming import standing

PATHS = [(1, "/doc/note"), (2, "/doc/para[.=3]"), (3, "//para")]
SUBS = [(1, 7, "1 and not 2"), (2, 8, "2"), (3, 9, "3")]


def test_batches_and_stream_agree(spark, tmp_path):
    spark.dataSource.register(ReplaySource)
    docs = spark.read.format("sieve_replay").option("count", 60).load()
    arrived = docs.select("doc_id", F.lit(1).cast("long").alias("version"), F.timestamp_seconds("doc_id").alias("ts"), "body")
    arrived.repartition(3).write.parquet(str(tmp_path / "in"))
    index = ix.build(spark, PATHS, "balanced")
    stream = arrivals(spark, str(tmp_path / "in"), standing.ARRIVAL)
    standing.deliver_batches(stream, lambda _: index, SUBS, str(tmp_path / "out"), str(tmp_path / "ck")).awaitTermination()
    got = {(r.user_id, r.doc_id) for r in spark.read.parquet(f"{tmp_path}/out/batch=*").select("user_id", "doc_id").collect()}
    found = filter_docs(markup.nodes(docs, "strict"), index, engine="sets")
    want = {(r.user_id, r.doc_id) for r in book.evaluate(found, docs, SUBS).collect()}
    assert got == want and len({u for u, _ in want}) == 3
    good, bad = split_well_formed(docs)
    assert good.count() == 60 and bad.count() == 0


def test_resends_and_statistics(spark, tmp_path):
    rows = [(1, 1, 0, "<a/>"), (1, 1, 5, "<a/>"), (1, 2, 9, "<b/>"), (2, 1, 7200, "<a/>")]
    df = spark.createDataFrame(rows, "doc_id long, version long, s long, body string").select("doc_id", "version", F.timestamp_seconds("s").alias("ts"), "body")
    df.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = standing.fresh_versions(arrivals(spark, str(tmp_path / "in"), standing.ARRIVAL))
    q = stream.writeStream.format("memory").queryName("fresh").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((r.doc_id, r.version) for r in spark.table("fresh").collect()) == [(1, 1), (1, 2), (2, 1)]
    counted = standing.statistics(arrivals(spark, str(tmp_path / "in"), standing.ARRIVAL).withColumn("query_id", F.lit(1)))
    q = counted.writeStream.format("memory").queryName("counted").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    assert sum(r.n for r in spark.table("counted").collect()) == 4
