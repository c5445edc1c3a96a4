"""Triples and index structure over streams of events.

The given timestamps have no zone; they are read as UTC instants, which watermarks need.
"""

from __future__ import annotations

import dataclasses

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.index_graph import ShapeIndex, edges_of, with_blocks
from ..storage import fresh_path, kept

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(EVENTS)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def source_dir(spark: SparkSession, table: DataFrame, files: int = 4) -> str:
    """The events as files in time order, a folder that a file stream reads."""
    path = fresh_path(spark, "events")
    table.select(*(f.name for f in T._parse_datatype_string(EVENTS).fields)).repartitionByRange(files, "ts").write.parquet(path)
    return path


def event_triples(stream: DataFrame) -> DataFrame:
    """(s, p, o, ts): a visit's value bucket for each event and the user's visit; stateless."""
    visit = F.concat(F.lit("visit:"), F.col("user_id").cast("string"), F.lit("/"), F.to_date("ts").cast("string"))
    bucket = F.concat(F.lit('"'), F.floor(F.col("value") / 20).cast("string"), F.lit('"'))
    user = F.concat(F.lit("user:"), F.col("user_id").cast("string"))
    edges = F.array(F.struct(visit.alias("s"), F.col("event_type").alias("p"), bucket.alias("o")), F.struct(user.alias("s"), F.lit("hasVisit").alias("p"), visit.alias("o")))
    return stream.select(F.inline(edges), "ts")


def tumbling(stream: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n_events"), F.round(F.sum("value"), 2).alias("total"))


def sliding(stream: DataFrame, size: str = "2 days", slide: str = "1 day", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", size, slide)).agg(F.count("*").alias("n_events"))


def session(stream: DataFrame, gap: str = "2 days", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n_events"))


def dedup(triples: DataFrame, late: str = "1 day") -> DataFrame:
    return triples.withWatermark("ts", late).dropDuplicatesWithinWatermark(["s", "p", "o"])


def enrich(stream: DataFrame, blocks: DataFrame) -> DataFrame:
    """Events with the block of their user; the static side is joined as Spark sees fit."""
    keyed = stream.withColumn("v", F.concat(F.lit("user:"), F.col("user_id").cast("string")))
    return keyed.join(blocks, "v", "left").select("event_id", "user_id", "block")


def view_then_buy(views: DataFrame, purchases: DataFrame, within: str = "1 day", late: str = "1 hour") -> DataFrame:
    """A view and a purchase of one user at most ``within`` later; both sides have watermarks, so state is bounded."""
    v = views.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("view_ts")).withWatermark("view_ts", late)
    p = purchases.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("buyer"), F.col("ts").alias("buy_ts")).withWatermark("buy_ts", late)
    return v.join(p, F.expr(f"user_id = buyer and buy_ts >= view_ts and buy_ts <= view_ts + interval {within}")).select("view_id", "purchase_id", "user_id")


def visit_shape(stream: DataFrame) -> DataFrame:
    """(user_id, n_events, kinds): the kinds of events that a user's state has gathered, after each batch."""

    def gather(key, frames, state):
        kinds, count = (set(filter(None, state.get[0].split(","))), state.get[1]) if state.exists else (set(), 0)
        for frame in frames:
            kinds |= set(frame["event_type"])
            count += len(frame)
        state.update((",".join(sorted(kinds)), count))
        import pandas as pd

        yield pd.DataFrame({"user_id": [key[0]], "n_events": [count], "kinds": [",".join(sorted(kinds))]})

    return stream.groupBy("user_id").applyInPandasWithState(gather, "user_id long, n_events long, kinds string", "kinds string, n long", "update", "NoTimeout")


def drain(frame: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and return its rows, kept in the shared folder."""
    spark, path = frame.sparkSession, fresh_path(frame.sparkSession, "drained")
    schema = frame.schema

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch_no", F.lit(number)).write.mode("overwrite").parquet(f"{path}/batch={number}")

    query = frame.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()
    query.awaitTermination()
    full = T.StructType([*schema.fields, T.StructField("batch_no", T.IntegerType())])
    try:
        found = spark.read.schema(full).parquet(f"{path}/batch=*")
        found.isEmpty()
    except Exception as e:  # a stream without a batch writes nothing
        if "PATH_NOT_FOUND" not in str(e):
            raise
        found = spark.createDataFrame([], full)
    return found


def shuffled_dir(spark: SparkSession, table: DataFrame, order: tuple[int, ...] = (2, 3, 0, 1)) -> str:
    """The events in time-ordered parts that arrive out of order: a file a part, written one after the other in ``order``."""
    path, columns = fresh_path(spark, "shuffled"), [f.name for f in T._parse_datatype_string(EVENTS).fields]
    top = table.agg(F.max("event_id").alias("m")).first()["m"] or 0
    part = F.floor(F.col("event_id") * len(order) / (top + 1))
    for k in order:
        table.where(part == k).select(*columns).coalesce(1).write.mode("append").parquet(path)
    return path


def timely_counts(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """(day, event_type, n_timely): events of days that the watermark hadn't closed when they came; later ones are dropped."""
    out = drain(tumbling(stream, late=late).drop("total"), "update")
    return out.groupBy(F.col("window.start").alias("day"), "event_type").agg(F.max("n_events").alias("n_timely"))


def late_counts(stream: DataFrame, table: DataFrame, late: str = "1 day") -> DataFrame:
    """(day, event_type, n_timely, n_late): what the watermark let through and what it dropped, against all events of ``table``."""
    every = table.groupBy(F.date_trunc("day", F.col("ts").cast("timestamp")).alias("day"), "event_type").agg(F.count("*").alias("n"))
    both = every.join(timely_counts(stream, late), ["day", "event_type"], "left")
    timely = F.coalesce("n_timely", F.lit(0))
    return both.select("day", "event_type", timely.alias("n_timely"), (F.col("n") - timely).alias("n_late"))


def to_memory(frame: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Run a stream over all that is there into a table of the driver's memory: for small results only."""
    query = frame.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return frame.sparkSession.table(name)


class Maintained:
    """An index that follows appended triples: sound after every batch, at the cost of the batch and the groups it touches.

    Known vertices keep their blocks and new ones share the block ``~new``; any partition with complete index edges
    only drops what can't match. The new triples and vertices are added as files. Counts are taken anew only
    for the index edges that a batch touches, from the folders of its labels. A new triple on an index edge that
    was there takes nothing from what the index promises of its block's members; one on a new index edge does, so
    labels of new index edges are no longer pruned until the index is refined again (``refine`` with these blocks as seed).
    A batch that comes again adds nothing.
    """

    def __init__(self, index: ShapeIndex):
        self.index, self._layouts, self._blocks = index, [index.layout], [index.blocks]

    def add(self, batch: DataFrame) -> None:
        index = self.index
        labels = [r["p"] for r in batch.select("p").distinct().collect()]
        own = index.layout.where(F.col("p").isin(*labels)) if labels else index.layout.limit(0)
        fresh = kept(batch.select("s", "p", "o").distinct().join(own.select("s", "p", "o"), ["s", "p", "o"], "left_anti"))
        ends = fresh.select(F.col("s").alias("v")).union(fresh.select("o")).distinct()
        unknown = kept(ends.join(index.blocks, "v", "left_anti").select("v", F.lit("~new").alias("block")))
        blocks = _all([*self._blocks, unknown])
        blocked = kept(with_blocks(fresh, blocks).select("s", "o", "s_block", "o_block", "p"), ("p",))
        layout = _all([*self._layouts, blocked])
        keys = ["p", "s_block", "o_block"]
        touched = kept(blocked.select(*keys).distinct())
        groups = layout.where(F.col("p").isin(*labels)) if labels else layout.limit(0)
        again = edges_of(groups.join(touched, keys, "left_semi"))
        edges = kept(index.edges.join(touched, keys, "left_anti").unionByName(again))
        scope = index.scope.forward | index.scope.backward
        barred = {r["p"] for r in touched.join(index.edges, keys, "left_anti").select("p").distinct().collect()} & scope
        self._layouts.append(blocked)
        self._blocks.append(unknown)
        self.index = dataclasses.replace(index, blocks=blocks, edges=edges, layout=layout, unstable_labels=index.unstable_labels | barred)

    def follow(self, triples: DataFrame) -> ShapeIndex:
        """Take in a stream of triples (s, p, o), batch by batch, and return the index."""
        path = fresh_path(triples.sparkSession, "maintained-state")
        query = triples.writeStream.foreachBatch(lambda batch, _: self.add(batch)).option("checkpointLocation", path).trigger(availableNow=True).start()
        query.awaitTermination()
        return self.index


def _all(parts: list[DataFrame]) -> DataFrame:
    whole = parts[0]
    for part in parts[1:]:
        whole = whole.unionByName(part)
    return whole


def triple_files(triples: DataFrame, files: int = 3) -> str:
    """Triples as files that a stream reads one by one."""
    path = fresh_path(triples.sparkSession, "triples")
    triples.select("s", "p", "o").repartition(files, "s").write.parquet(path)
    return path


def triples_from(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema("s string, p string, o string").option("maxFilesPerTrigger", files_per_trigger).parquet(path)
