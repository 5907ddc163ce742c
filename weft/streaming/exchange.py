"""Exchange of a stream of messages: every micro-batch is shredded, and its rows are appended to the blocks.

Blocks are sets and identifiers are pure functions of values, so the order and the cutting of the
stream do not matter: the final blocks, made distinct when they are read, are those of one batch run. A batch reads
nothing of those before it. Whenever the number of batches has doubled, the parts so far are made distinct into one, so
all batches together rewrite a row a logarithmic number of times. A repeated batch (after a failure) overwrites its own
part, and a compaction counts once it is complete.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weft.mapping.logical import Mapping
from weft.operators.target import assemble, shred
from weft.plans.graph import build_graph, source_rows
from weft.schema.types import Path


class StreamExchange:
    def __init__(self, mappings: list[Mapping], top: Path, static: dict[str, DataFrame], streamed: str, folder: str):
        self.graph, self.static, self.streamed, self.folder = build_graph(mappings, top), static, streamed, folder

    def _parts(self, spark: SparkSession, p: Path) -> list[str]:
        """The newest complete compaction and the batches after it."""
        root = spark._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{'.'.join(p)}")
        fs = root.getFileSystem(spark._jsc.hadoopConfiguration())
        if not fs.exists(root):
            return []
        whole = [s.getPath() for s in fs.listStatus(root) if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(s.getPath(), "_SUCCESS"))]
        numbers = [(x.getName().rpartition("-")[0], int(x.getName().rpartition("-")[2]), x.toString()) for x in whole]
        last = max((n for kind, n, _ in numbers if kind == "upto"), default=-1)
        return [x for kind, n, x in numbers if (kind == "upto" and n == last) or (kind == "batch" and n > last)]

    def read(self, spark: SparkSession, p: Path) -> DataFrame | None:
        """A set's block so far, distinct; None before its first batch."""
        parts = self._parts(spark, p)
        return spark.read.parquet(*parts).distinct() if parts else None

    def write(self, batch: DataFrame, number: int) -> None:
        """foreachBatch function."""
        self.append(shred(self.graph, {**self.static, self.streamed: batch}), batch.sparkSession, number)

    def append(self, blocks: dict[Path, DataFrame], spark: SparkSession, number: int) -> None:
        for p, df in blocks.items():
            df.write.mode("overwrite").parquet(f"{self.folder}/{'.'.join(p)}/batch-{number}")
        if number + 1 >= 4 and (number + 1) & number == 0:
            self.compact(spark, number)

    def compact(self, spark: SparkSession, upto: int) -> None:
        """Put the parts of the batches up to one into a single distinct part."""
        for p in self.graph.nodes:
            df = self.read(spark, p)
            if df is not None:
                df.write.mode("overwrite").parquet(f"{self.folder}/{'.'.join(p)}/upto-{upto}")

    def start(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(self.write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

    def target(self, spark: SparkSession) -> DataFrame:
        blocks = {}
        for p in self.graph.nodes:
            df = self.read(spark, p)
            if df is not None:
                blocks[p] = df
        return assemble(self.graph, blocks)


def windowed_counts(events: DataFrame, window: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Events by window, user and type with a watermark; ts must be cast from timestamp_ntz first, which a watermark rejects."""
    ts = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return ts.groupBy(F.window("ts", window).alias("w"), "user_id", "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "user_id", "event_type", "n", "total")


def deduplicated(stream: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    """First rows by key within the watermark; state is bounded, and a repeat later than that shows again."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def assembled(stream: DataFrame, keys: list[str], child: list[str], window: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Nested elements of a stream: for each window and key an element with the set of its children, kept in state until the
    watermark has passed the window, and emitted once (append mode). ``ts`` is the event time. Later rows are left out."""
    ts = stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    out = ts.groupBy(F.window("ts", window).alias("w"), *keys).agg(F.array_sort(F.collect_set(F.struct(*child))).alias("child"))
    return out.select(F.col("w.start").alias("start"), *keys, "child")


class StreamsExchange:
    """Exchange with source patterns over several streams: the pattern of every mapping is a join of streams (with
    static tables, if some sources are), whose rows are shredded and appended as above. A row joins all later rows of its
    partners; sources with a watermark and conditions on time bound the state of the joins."""

    def __init__(self, mappings: list[Mapping], top: Path, sources: dict[str, DataFrame], folder: str):
        self.graph, self.sources, self.folder = build_graph(mappings, top), sources, folder
        self.parts = {m.name: StreamExchange([m], top, {}, "", f"{folder}/{m.name}") for m in self.graph.mappings}

    def run(self, checkpoint: str) -> None:
        """Work off what the streams hold now."""
        started = []
        for m in self.graph.mappings:
            part = self.parts[m.name]

            def write(batch: DataFrame, number: int, part=part) -> None:
                part.append(shred(part.graph, {}, rows={part.graph.mappings[0].name: batch}), batch.sparkSession, number)

            rows = source_rows(m, self.sources)
            started.append(rows.writeStream.foreachBatch(write).option("checkpointLocation", f"{checkpoint}/{m.name}").trigger(availableNow=True).start())
        for q in started:
            q.awaitTermination()

    def target(self, spark: SparkSession) -> DataFrame:
        blocks: dict[Path, DataFrame] = {}
        for part in self.parts.values():
            for p in self.graph.nodes:
                df = part.read(spark, p)
                if df is not None:
                    blocks[p] = blocks[p].unionByName(df) if p in blocks else df
        return assemble(self.graph, {p: df.distinct() for p, df in blocks.items()})
