"""Update feeds: a stream of events becomes micro-batches of edge updates that maintain a layered summary.

State is a directory of versions, one per batch id, each with graph, levels and the last operation of every pair; a batch that is replayed after a restart
finds its version and does nothing, so every batch counts once. An operation counts only if it is newer, by (time, event id), than the last one of its pair, so
late and repeated events and events out of order between micro-batches end in the state that their order in time gives; none is dropped. Readers take the newest complete version and
are never blocked: writing a version and renaming its marker is the only swap.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsum.operators import construct as C
from graphsum.operators import layered as LA
from graphsum.operators.construct import LayeredSummary
from graphsum.sources import graphs
from graphsum.sources.graphs import DataGraph
from graphsum.sources.scratch import Scratch

WATERMARK = "10 minutes"
LAST = "src long, dst long, op string, kind string, ts timestamp, seq long"


class VersionedState:
    """``root/v=<batch>/{nodes,edges,levels,last}`` with a ``_done`` marker as the last file written."""

    def __init__(self, spark: SparkSession, root: str, k: int, keep: int = 3):
        self.spark, self.root, self.k, self.keep = spark, root, k, keep

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def versions(self) -> list[int]:
        fs, p = self._fs(self.root)
        if not fs.exists(p):
            return []
        out = []
        for st in fs.listStatus(p):
            name = st.getPath().getName()
            if name.startswith("v=") and fs.exists(self._fs(f"{self.root}/{name}/_done")[1]):
                out.append(int(name[2:]))
        return sorted(out)

    def read(self, version: int | None = None) -> tuple[DataGraph, LayeredSummary]:
        v = self.versions()[-1] if version is None else version
        at = f"{self.root}/v={v}"
        r = self.spark.read.parquet
        return DataGraph(r(f"{at}/nodes"), r(f"{at}/edges")), LayeredSummary(self.k, r(f"{at}/levels"))

    def last_operations(self) -> DataFrame:
        """``src, dst, op, kind, ts, seq``: the last operation of every pair so far."""
        done = self.versions()
        return self.spark.read.schema(LAST).parquet(f"{self.root}/v={done[-1]}/last") if done else self.spark.createDataFrame([], LAST)

    def commit(self, version: int, g: DataGraph, s: LayeredSummary, last: DataFrame | None = None) -> float:
        """Writes a version; returns the milliseconds of the swap itself."""
        at = f"{self.root}/v={version}"
        g.nodes.write.mode("overwrite").parquet(f"{at}/nodes")
        g.edges.write.mode("overwrite").parquet(f"{at}/edges")
        s.levels.write.mode("overwrite").parquet(f"{at}/levels")
        (self.spark.createDataFrame([], LAST) if last is None else last).write.mode("overwrite").parquet(f"{at}/last")
        t = time.perf_counter()
        fs, p = self._fs(f"{at}/_done")
        fs.create(p, True).close()
        swap = (time.perf_counter() - t) * 1000
        for old in self.versions()[: -self.keep]:
            f, q = self._fs(f"{self.root}/v={old}")
            f.delete(q, True)
        return swap


def with_new_nodes(g: DataGraph, s: LayeredSummary, updates: DataFrame, scratch: Scratch) -> tuple[DataGraph, LayeredSummary]:
    """Users and items that the graph does not hold yet enter it under the root."""
    k = graphs.KIND
    ends = updates.select(F.col("src").alias("oid")).unionByName(updates.select(F.col("dst").alias("oid"))).distinct().join(g.nodes.select("oid"), "oid", "left_anti")
    fresh = scratch.save(ends.select("oid", F.when(F.col("oid") < (k["user"] + 1) * graphs.BASE, "user").otherwise("item").alias("label")), "fresh")
    if fresh.isEmpty():
        return g, s
    sub = DataGraph(fresh, g.edges.limit(0))
    cross = fresh.select(F.lit(graphs.ROOT).cast("long").alias("src"), F.col("oid").alias("dst"), F.lit("tree").alias("kind"))
    return LA.add_subgraph_layered(g, s, sub, cross, scratch)


def apply_batch(state: VersionedState, batch: DataFrame, batch_id: int) -> None:
    """``foreachBatch`` body over events; replays are idempotent."""
    done = state.versions()
    if done and done[-1] > batch_id:
        return
    spark = batch.sparkSession
    scratch = Scratch(spark, "feed")
    if done:
        g, s = state.read()
    else:
        root = spark.range(1).select(F.lit(graphs.ROOT).cast("long").alias("oid"), F.lit("ROOT").alias("label"))
        g = DataGraph(root, spark.createDataFrame([], "src long, dst long, kind string"))
        s = C.build_layered(g, state.k, scratch)
    at = F.struct("ts", "seq")
    up = graphs.activity_updates(batch).withColumn("ts", F.col("ts").cast("timestamp"))
    up = up.groupBy("src", "dst").agg(F.max_by(F.struct("op", "kind", "ts", "seq"), at).alias("l")).select("src", "dst", "l.*")
    last = state.last_operations()
    known = last.select("src", "dst", F.col("ts").alias("known_ts"), F.col("seq").alias("known_seq"))
    newer = F.col("known_ts").isNull() | (at > F.struct(F.col("known_ts").alias("ts"), F.col("known_seq").alias("seq")))
    up = scratch.save(up.join(known, ["src", "dst"], "left").where(newer).select("src", "dst", "op", "kind", "ts", "seq"), "updates")
    last = last.join(up.select("src", "dst"), ["src", "dst"], "left_anti").unionByName(up)
    g, s = with_new_nodes(g, s, up, scratch)
    now = LA.LayeredState.open(g, s, scratch)
    now = now.apply(now.normalise(up))
    state.commit(batch_id + 1, now.graph(), now.summary(), last)
    scratch.clear()


def run_feed(spark: SparkSession, source: DataFrame, state: VersionedState, checkpoint: str):
    """Drains ``source`` (a stream of events) into ``state`` and returns the finished query."""
    q = source.writeStream.foreachBatch(lambda df, i: apply_batch(state, df, i)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def late_events(source: DataFrame, newest: DataFrame, delay: str = WATERMARK) -> DataFrame:
    """Events older than the newest time of ``newest`` (ts) less the delay: what a watermark would drop."""
    edge = newest.agg(F.max("ts").alias("newest"))
    return source.crossJoin(F.broadcast(edge)).where(F.col("ts") < F.col("newest") - F.expr(f"INTERVAL {delay}")).drop("newest")


def counts(events: DataFrame, kind: str) -> DataFrame:
    """Events per window, for batch and stream alike: ``start, stop, n`` of tumbling, sliding or session windows."""
    w = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "1 hour", "15 minutes"), "session": F.session_window("ts", "30 minutes")}[kind]
    keys = [w.alias("w")] if kind != "session" else [w.alias("w"), "user_id"]
    out = events.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    more = ["user_id"] if kind == "session" else []
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), *more, "n")


def last_operations(source: DataFrame) -> DataFrame:
    """Per (user, item) the last operation so far, by (time, event id), as an update stream of keyed state: ``user_id, item, op, at`` (nanoseconds)."""
    rows = source.select("user_id", F.get_json_object("props", "$.k").cast("long").alias("item"), "ts", "event_id", F.when(F.col("event_type") == "error", "-").otherwise("+").alias("op"))
    last = rows.groupBy("user_id", "item").agg(F.max_by(F.struct("op", "ts"), F.struct("ts", "event_id")).alias("l"))
    return last.select("user_id", "item", "l.op", (F.unix_micros("l.ts") * 1000).alias("at"))
