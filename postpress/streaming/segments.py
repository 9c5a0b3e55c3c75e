"""Index segments of a stream of events: each micro-batch is coded under static models and appended.

Rows that come later than the watermark allows go to a side segment, so that nothing is lost; the union of all
segments is the batch index. Segments hold absolute document numbers (a list's base is where its range of documents begins), so that
no state is carried from batch to batch but the latest time.
"""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

from ..codecs.base import Codec
from ..operators.index import SEGMENT_WIDTH, to_lists
from ..plans.coding import decode_both, encode_both
from ..sources.tables import SCHEMAS


def _terms() -> Column:
    return F.array(F.concat(F.lit("type:"), F.col("event_type")), F.concat(F.lit("user:"), F.col("user_id").cast("string")))


def event_postings(events: DataFrame) -> DataFrame:
    """(term, docid, freq) of events: terms are types and users, document numbers event ids from 1."""
    return events.select((F.col("event_id") + 1).alias("docid"), F.explode(_terms()).alias("term")).groupBy("term", "docid").agg(F.count("*").alias("freq"))


def segment_lists(postings: DataFrame) -> DataFrame:
    """Lists of a segment, cut by document range: no row grows with the stream."""
    return to_lists(postings, SEGMENT_WIDTH)


def append_segment(events: DataFrame, path: str, batch: int, side: bool, codecs: dict[str, Codec]) -> None:
    """Write one segment's coded lists under its own directory; a batch that is tried again replaces it."""
    rows = encode_both(segment_lists(event_postings(events)), codecs)
    rows.withColumn("batch", F.lit(batch)).withColumn("side", F.lit(side)).write.mode("overwrite").parquet(f"{path}/{'side' if side else 'main'}-{batch:06d}")


def _latest(spark: SparkSession, tops: str, before: int):
    """Latest time of the batches before, from the rows that they left: it outlives the process."""
    try:
        rows = spark.read.schema("batch long, top timestamp_ntz").parquet(tops)
    except AnalysisException:  # the first batch of all
        return None
    return rows.where(F.col("batch") < before).agg(F.max("top")).first()[0]


def index_stream(spark: SparkSession, source: str, path: str, codecs: dict[str, Codec], delay: str = "10 minutes", files_per_batch: int = 1) -> StreamingQuery:
    """Start the stream over Parquet files of events; ends when all files are read.

    The watermark is the latest time of the batches before, which each of them leaves in a table of its own: a stream
    that is started again goes on with it. Which segment a row is in makes no difference to the union of all.
    """
    stream = spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_batch).parquet(source)
    tops = f"{path}-tops"

    def each(batch: DataFrame, number: int) -> None:
        batch = batch.persist()
        latest = _latest(spark, tops, number)
        late = F.col("ts") < F.lit(latest).cast("timestamp_ntz") - F.expr(f"INTERVAL {delay}") if latest is not None else F.lit(False)
        for side in (False, True):
            part = batch.where(late if side else ~late)
            if part.limit(1).count():
                append_segment(part, path, number, side, codecs)
        batch.agg(F.lit(number).cast("long").alias("batch"), F.max("ts").alias("top")).write.mode("overwrite").parquet(f"{tops}/of={number}")
        batch.unpersist()

    return stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()


def read_segments(spark: SparkSession, path: str, codecs: dict[str, Codec]) -> DataFrame:
    """(term, docid, freq, batch, side) of all segments."""
    rows = spark.read.parquet(f"{path}/*").withColumn("term", F.concat_ws("/", "batch", "side", "term"))
    parts = F.split("term", "/", 3)
    return decode_both(rows, codecs).select(parts[2].alias("term"), "docid", "freq", parts[0].cast("int").alias("batch"), parts[1].cast("boolean").alias("side"))


def merge_segments(spark: SparkSession, path: str, codecs: dict[str, Codec]) -> DataFrame:
    """Lists of the whole index, from all segments."""
    return segment_lists(read_segments(spark, path, codecs).groupBy("term", "docid").agg(F.sum("freq").alias("freq")))


def deduplicated(events: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Events once each, if copies come within the delay; state older than the watermark is dropped. For streams and tables."""
    if not events.isStreaming:
        return events.dropDuplicates(["event_id"])
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


#: Events of a file of a stream's input.
FILE_EVENTS = 1_000_000


def write_by_time(events: DataFrame, path: str, size: int = FILE_EVENTS) -> int:
    """Write events as files of about `size` rows, each a range of time; returns their number.

    Streams take files by the time at which they were written, so that they are written one after the other. All events of
    one time are in one file: none is older than a file before.
    """
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    total, low = events.agg(F.count("*"), F.min(at)).first()
    parts = -(-total // size)
    cuts = events.select(F.percentile_approx(at, [k / parts for k in range(1, parts)], 10_000)).first()[0] if parts > 1 and low is not None else []
    cuts = sorted(set(cuts) - {low})
    if not cuts:
        events.coalesce(1).write.parquet(path)
        return 1
    part = sum((F.coalesce(at >= c, F.lit(False)).cast("int") for c in cuts[1:]), F.coalesce(at >= cuts[0], F.lit(False)).cast("int"))
    events.withColumn("part", part).repartition("part").write.partitionBy("part").parquet(f"{path}-dealt")  # dealt once, so that a file reads its own rows alone
    for k in range(len(cuts) + 1):
        events.sparkSession.read.schema(events.schema).parquet(f"{path}-dealt/part={k}").coalesce(1).write.mode("append").parquet(path)
    return len(cuts) + 1


def stream_to_files(stream: DataFrame, path: str, mode: str) -> DataFrame:
    """Run a stream over all that its input holds; each batch's rows go to a folder of its own. The rows of all batches."""

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    stream.writeStream.foreachBatch(each).outputMode(mode).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{path}/*")


def last_docids(events: DataFrame) -> DataFrame:
    """(term, docid, df): each term's last document number and length so far, the only state that gaps across segments would need."""
    each = events.select((F.col("event_id") + 1).alias("docid"), F.explode(_terms()).alias("term"))
    return each.groupBy("term").agg(F.max("docid").alias("docid"), F.count("*").alias("df"))


def windowed_counts(events: DataFrame, size: str = "10 minutes", slide: str | None = None, gap: str | None = None) -> DataFrame:
    """Events by type and tumbling, sliding or session window; for streams as well as tables."""
    by = F.session_window("ts", gap) if gap else F.window("ts", size, slide or size)
    return events.groupBy(by.alias("w"), "event_type").agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def last_before(left: DataFrame, right: DataFrame, by: str, at: str, keep: str) -> DataFrame:
    """As-of join: for each left row the last right row of the same key at or before it. Union and a window; no range join."""
    both = left.select(by, at, F.struct(*left.columns).alias("l"), F.lit(None).cast(right.schema[keep].dataType).alias("r"), F.lit(1).alias("o")).unionByName(
        right.select(by, at, F.lit(None).cast(left.select(F.struct(*left.columns)).schema[0].dataType).alias("l"), F.col(keep).alias("r"), F.lit(0).alias("o"))
    )
    w = Window.partitionBy(by).orderBy(at, "o").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("found", F.last("r", ignorenulls=True).over(w)).where("o = 1").select("l.*", F.col("found").alias(f"last_{keep}"))
