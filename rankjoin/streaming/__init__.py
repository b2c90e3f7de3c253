"""Insert-only maintenance of top-k answers over streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankjoin.functions.dioid import MAX_PLUS, Dioid
from rankjoin.operators.binary import oneshot_topk
from rankjoin.operators.compose import best_rows
from rankjoin.operators.frames import settled
from rankjoin.relation import SCORE, Relation


class TopKMaintainer:
    """The k best of r join s while tuples arrive on both sides.

    An answer over old and new tuples is the k best of the old answer and of the joins that touch a new tuple. The inputs so far are
    read back by ``old_r`` and ``old_s`` (tables that the caller appends to); the answer is at most k rows. Best scores have no
    inverse, so deletions are not supported.
    """

    def __init__(self, k: int, dioid: Dioid = MAX_PLUS):
        self.k, self.dioid, self.answer = k, dioid, None

    def add(self, old_r: Relation, old_s: Relation, new_r: Relation, new_s: Relation) -> DataFrame:
        whole_s = Relation(old_s.df.unionByName(new_s.df), old_s.attrs, old_s.name)
        parts = [oneshot_topk(new_r, whole_s, self.k, self.dioid), oneshot_topk(old_r, new_s, self.k, self.dioid)]
        output = [c for c in parts[0].columns if c != "score"]
        x = parts[0].unionByName(parts[1])
        x = x if self.answer is None else x.unionByName(self.answer)
        best = x.groupBy(*output).agg(self.dioid.plus(F.col("score")).alias("score"))
        self.answer = settled(best_rows(best, self.k, self.dioid, output), self.k)
        return self.answer


def stream_topk(spark: SparkSession, path: str, schema: str, attrs: tuple[str, ...], score, k: int, *, files_per_batch: int = 1, state: str | None = None) -> DataFrame:
    """The k best tuples of a stream of files: each micro-batch is cut to its k best and merged into the answer of at most k rows.

    ``state``: a shared folder for the stream's log and the answer after each micro-batch, written under the batch's number. A later call
    goes on from there, and a batch that is run again after a failure starts from the answer before it, so no tuple counts twice.
    Without it the answer lives as long as the call.
    """
    held: list[DataFrame] = []
    order = [F.col(SCORE).desc(), *attrs]

    def answer(before: int) -> DataFrame | None:
        """The answer after the last batch with a number below ``before``."""
        jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
        folder = jvm.org.apache.hadoop.fs.Path(f"{state}/answers")
        files = folder.getFileSystem(conf)
        done = [int(f.getPath().getName()) for f in files.listStatus(folder) if files.exists(jvm.org.apache.hadoop.fs.Path(f.getPath(), "_SUCCESS"))] if files.exists(folder) else []
        last = max((n for n in done if n < before), default=None)
        return None if last is None else spark.read.parquet(f"{state}/answers/{last}")

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.select(*attrs, score.alias(SCORE)).filter(F.col(SCORE).isNotNull()).orderBy(*order).limit(k)
        old = answer(number) if state else held[0] if held else None
        both = (new if old is None else old.unionByName(new)).orderBy(*order).limit(k)
        if state:
            both.write.mode("overwrite").parquet(f"{state}/answers/{number}")
        else:
            held[:] = [settled(both, k)]

    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    writer = source.writeStream.foreachBatch(merge).trigger(availableNow=True)
    query = (writer.option("checkpointLocation", f"{state}/log") if state else writer).start()
    query.awaitTermination()
    if state and (last := answer(1 << 62)) is not None:
        held[:] = [last]
    if held:
        return held[0].withColumnRenamed(SCORE, "score")
    empty = spark.createDataFrame([], source.schema)
    return empty.select(*attrs, score.alias("score"))


def window_best(events: DataFrame, time: str, size: str, keys: tuple[str, ...], score, watermark: str = "1 day", slide: str | None = None) -> DataFrame:
    """Best score of each key in each window; rows later than the watermark are dropped by the engine, which counts them."""
    span = F.window(time, size, slide) if slide else F.window(time, size)
    return events.withWatermark(time, watermark).groupBy(span.alias("w"), *keys).agg(F.max(score).alias("score"))


def session_best(events: DataFrame, time: str, gap: str, keys: tuple[str, ...], score, watermark: str = "1 day") -> DataFrame:
    return events.withWatermark(time, watermark).groupBy(F.session_window(time, gap).alias("w"), *keys).agg(F.max(score).alias("score"))


def stream_window_topk(spark: SparkSession, path: str, schema: str, time: str, size: str, keys: tuple[str, ...], score, k: int, name: str) -> DataFrame:
    """The k best keys of each window over all files that are there, ties by key, null keys last.

    Each micro-batch is cut to its k best keys of each window and merged into the answer of at most k rows a window: a key that is ahead
    of another in the batch that holds the other's best score is ahead of it at the end, so a cut loses nothing. No row a key is kept or sent to the driver.
    """
    from pyspark.sql import Window

    held: list[DataFrame] = []
    order = Window.partitionBy("start").orderBy(F.col("score").desc(), *[F.col(c).asc_nulls_last() for c in keys])

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.select(F.window(time, size).start.alias("start"), *keys, score.alias("score"))
        both = new.unionByName(held[0].drop("pos")) if held else new
        best = both.groupBy("start", *keys).agg(F.max("score").alias("score"))
        answer = best.withColumn("pos", F.row_number().over(order)).filter(F.col("pos") <= k).persist()
        held[:] = [settled(answer, answer.count())]
        if held[0] is not answer:
            answer.unpersist()

    source = spark.readStream.schema(schema).parquet(path)
    source.writeStream.queryName(name).foreachBatch(merge).trigger(availableNow=True).start().awaitTermination()
    if held:
        return held[0]
    merge(spark.createDataFrame([], source.schema), 0)
    return held[0]
