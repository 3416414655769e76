"""Standing queries over arriving documents.

``matches`` is a map over the stream (event engine, screen included): no state and no watermark, as each document is
judged alone; late documents are matched like any other. ``deliver_batches`` hands every micro-batch to the set engine or the event
engine in ``foreachBatch`` and writes deliveries idempotently by batch. ``statistics`` is what a watermark is for: counts per
window drop rows behind it. New versions of a document are judged anew, resends of a version are dropped. Profiles may
change between batches: ``index_at`` is asked for the index in force once a batch.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve import book
from pathsieve.index.build import StepIndex
from pathsieve.match import events
from pathsieve.match.filter import filter_docs
from pathsieve.shred import markup

ARRIVAL = "doc_id long, version long, ts timestamp, body string"


def fresh_versions(arrivals: DataFrame, delay: str = "1 day") -> DataFrame:
    """Arrivals without resends of the same version inside the watermark's delay."""
    return arrivals.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["doc_id", "version"])


def matches(documents: DataFrame, index: StepIndex, screen: bool = True) -> DataFrame:
    """``documents`` (doc_id, nodes as ``events.as_documents`` makes them), a stream or not -> (doc_id, query_id)."""
    return events.filter_docs(documents, index, screen).select("doc_id", F.explode("matched").alias("query_id"))


def deliver_batches(arrivals: DataFrame, index_at: Callable[[int], StepIndex], subs, path: str, checkpoint: str, html: bool = False, engine: str = "events", available_now: bool = True):
    """Start the query that shreds, matches and delivers each micro-batch; (user_id, doc_id, body) under ``path``/batch=n."""
    def one(batch: DataFrame, batch_id: int) -> None:
        docs = batch.groupBy("doc_id").agg(F.max_by("body", "version").alias("body")).persist()
        nodes = markup.nodes(docs, "lenient", html)
        found = filter_docs(nodes, index_at(batch_id), screen=True, engine=engine)
        book.write_deliveries(book.unicast(book.evaluate(found, docs, subs), docs), path, batch_id)
        docs.unpersist()

    writer = arrivals.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def statistics(matched: DataFrame, window: str = "1 hour", slide: str | None = None, delay: str = "2 hours") -> DataFrame:
    """``matched`` with ts and query_id -> matches per window; rows behind the watermark are dropped."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return matched.withWatermark("ts", delay).groupBy(w.alias("w"), "query_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("started"), "query_id", "n")
