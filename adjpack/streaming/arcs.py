"""Streams of arcs: windowed counts, late rows, gaps with state, and repacking of the shards that a batch touches."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.ints import fold_int
from ..operators import kernel, packed, shards
from ..params import PACKED, PackParams
from ..sources.tables import cut, load, new_folder


def events_stream(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a stream of files; load() gives the schema."""
    schema = load(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)


def windowed(events: DataFrame, kind: str = "tumbling", by: str = "event_type") -> DataFrame:
    """start, `by`, arcs, users: tumbling windows of a day, or sliding ones of a day every 12 hours."""
    w = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "1 day", "12 hours")
    return events.groupBy(w.alias("w"), by).agg(F.count("*").alias("arcs"), F.sum("value").alias("v")).select(F.col("w.start").alias("start"), by, "arcs")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """user_id, start, end, arcs: sessions of users."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("arcs")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "arcs")


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """src, dst, ts: arcs of users and events, each once within the watermark."""
    return events.select(F.col("user_id").alias("src"), F.col("event_id").alias("dst"), F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["src", "dst"])


def gap_state(arcs: DataFrame) -> DataFrame:
    """src, dst, gap for a stream of arcs whose dst grows for each src; state is the last dst of each src. Works on a batch of the stream
    at a time, in order of dst; what isn't larger than the last one is given a null gap."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def run(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(frames)).sort_values("dst")  # rows of one key in one micro-batch
        out = []
        for y in rows["dst"].tolist():
            if last is None:
                out.append(fold_int(y - key[0]))
            elif y > last:
                out.append(y - last - 1)
            else:
                out.append(None)
            last = y if last is None else max(last, y)
        state.update((last,))
        yield pd.DataFrame({"src": key[0], "dst": rows["dst"].tolist(), "gap": pd.array(out, "Int64")})

    return arcs.select("src", "dst").groupBy("src").applyInPandasWithState(run, "src long, dst long, gap long", "last long", "append", GroupStateTimeout.NoTimeout)


def drain(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there now and give its rows, from Parquet files: each batch has a folder of its own, which it overwrites if
    it runs again; in complete mode the last batch has all. Files and the stream's state lie in the shared folder."""
    spark = stream.sparkSession
    at = new_folder(spark, name)
    done: list[str] = []

    def put(batch: DataFrame, epoch: int) -> None:
        to = f"{at}/rows/{epoch}"
        batch.write.mode("overwrite").parquet(to)
        if to not in done:
            done.append(to)

    q = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", checkpoint or f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    if not done:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*(done if mode == "append" else done[-1:]))


class RepackSink:
    """foreachBatch sink: keeps a packed graph of shards of shard_nodes nodes. A batch is kept as it came, and merged with the lists of the shards that
    it touches, which are packed anew; nothing else is read, so a batch costs the links of its shards, whatever came before. Lists are
    sets, so a batch that runs again changes nothing."""

    def __init__(self, path: str, p: PackParams, shard_nodes: int):
        self.path, self.p, self.size = path, p, -(-shard_nodes // p.j) * p.j

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        spark, shard = batch.sparkSession, F.col("src") - F.pmod("src", F.lit(self.size))
        batch.select("src", "dst").write.mode("overwrite").parquet(f"{self.path}/log/epoch={epoch}")
        new = spark.read.schema("src long, dst long").parquet(f"{self.path}/log/epoch={epoch}").select(shard.alias("shard"), "src", "dst")
        dirty = new.where("shard >= 0").select("shard").distinct()  # with a filter, so that it prunes the folders of lists
        every = new
        if self._exists(spark):
            old = packed.PackedGraph(self._rows(spark).join(dirty, "shard", "left_semi"), self.p, 0)
            every = new.unionAll(old.arcs().select(shard.alias("shard"), "src", "dst"))
        sizes = dirty.select("shard", F.lit(-1).cast("long").alias("src"), F.lit(self.size).cast("long").alias("dst"))
        p = self.p
        rows = every.unionAll(sizes).groupBy("shard").applyInArrow(lambda t: packed.packed_table(kernel.Encoded(shards.lists_of(t)[0], p)), PACKED)
        rows = cut(rows, "repacked")  # whole before the folders that it was read from are replaced
        rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("shard").parquet(f"{self.path}/lists")

    def _exists(self, spark: SparkSession) -> bool:
        at = spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/lists")
        return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)

    def _rows(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema(PACKED).parquet(f"{self.path}/lists").select(*packed.PACKED_NAMES)

    def read(self, spark: SparkSession) -> packed.PackedGraph:
        rows = self._rows(spark)
        return packed.PackedGraph(rows, self.p, rows.agg(F.max("shard")).first()[0] + self.size)
