"""Inverted index: document numbers, postings, gaps, lists, filters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.columns import strip_tags, tokens
from ..sources.shared import materialise
from ..sources.tables import read_table


#: Document numbers of a list segment: no row and no window partition holds more of a list.
SEGMENT_WIDTH = 1 << 20


def assign_docids(docs: DataFrame, order: list[str], out: str = "docid") -> DataFrame:
    """docs numbered 1..N in the given order, with no window over all rows.

    Rows are dealt by ranges of the order, sorted, and written with their range and their place in it (ranges come from
    samples: they must not be drawn twice). Each range's count, a row for each partition, gives the numbers its rows begin with.
    """
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    keys = [F.col(c).asc_nulls_first() for c in order]
    dealt = materialise(docs.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_id", F.monotonically_increasing_id()), "ordered")
    part, place = F.call_function("shiftright", F.col("_id"), F.lit(33)), F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))
    before, total = [], 0
    for r in sorted(dealt.groupBy(part.alias("part")).agg(F.count("*").alias("n")).collect()):
        before.append((r.part, total))
        total += r.n
    starts = spark.createDataFrame(before, "_part bigint, _before bigint")  # a row for each range
    return dealt.withColumn("_part", part).join(F.broadcast(starts), "_part").withColumn(out, F.col("_before") + place + 1).drop("_id", "_part", "_before")


def build_postings(docs: DataFrame, terms: Column, positions: bool = False) -> DataFrame:
    """(term, docid, freq[, positions]) of (docid, ...) rows; terms: an array column. Counts are summed before the shuffle."""
    if positions:
        each = docs.select("docid", F.posexplode(terms).alias("pos", "term"))
        return each.groupBy("term", "docid").agg(F.count("*").alias("freq"), F.sort_array(F.collect_list((F.col("pos") + 1).cast("int"))).alias("positions"))
    return docs.select("docid", F.explode(terms).alias("term")).groupBy("term", "docid").agg(F.count("*").alias("freq"))


def positioned(postings: DataFrame, width: int = SEGMENT_WIDTH) -> DataFrame:
    """postings with pos, gap and df.

    Windows run inside segments of `width` document numbers; what a segment has to know of those before it (their count
    and last number) comes from one row for each segment, so that a term in every document isn't one task's work.
    """
    rows = postings.withColumn("seg", F.floor((F.col("docid") - 1) / width).cast("int"))
    upto = Window.partitionBy("term").orderBy("seg")
    heads = rows.groupBy("term", "seg").agg(F.count("*").alias("_n"), F.max("docid").alias("_last"))
    heads = heads.select("term", "seg", (F.sum("_n").over(upto) - F.col("_n")).alias("_before"), F.lag("_last", 1, 0).over(upto).alias("_prev"), F.sum("_n").over(Window.partitionBy("term")).alias("df"))
    inner = Window.partitionBy("term", "seg").orderBy("docid")
    met = rows.join(heads, ["term", "seg"])
    return met.select(*postings.columns, "df", (F.col("_before") + F.row_number().over(inner)).alias("pos"), (F.col("docid") - F.coalesce(F.lag("docid").over(inner), F.col("_prev"))).alias("gap"))


def to_gaps(postings: DataFrame) -> DataFrame:
    """(term, pos, gap, freq): differences of document numbers, from a number 0 in front."""
    return positioned(postings).select("term", "pos", "gap", "freq")


def from_gaps(gaps: DataFrame, width: int = SEGMENT_WIDTH) -> DataFrame:
    """(term, docid, freq): running sums inside segments of `width` postings; what lies before a segment is one sum of it."""
    rows = gaps.withColumn("_seg", F.floor((F.col("pos") - 1) / width).cast("int"))
    heads = rows.groupBy("term", "_seg").agg(F.sum("gap").alias("_sum"))
    heads = heads.select("term", "_seg", (F.sum("_sum").over(Window.partitionBy("term").orderBy("_seg")) - F.col("_sum")).alias("_before"))
    inner = Window.partitionBy("term", "_seg").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return rows.join(heads, ["term", "_seg"]).select("term", (F.col("_before") + F.sum("gap").over(inner)).alias("docid"), "freq")


def filter_lists(postings: DataFrame, min_df: int = 128, multiple: int = 128) -> DataFrame:
    """postings with pos, gap, df and kept: false for short lists and for what is over a multiple."""
    return positioned(postings).withColumn("kept", (F.col("df") >= min_df) & (F.col("pos") <= F.col("df") - F.col("df") % multiple))


def to_lists(postings: DataFrame, width: int | None = None, min_df: int = 1, multiple: int = 1) -> DataFrame:
    """(term, seg, base, n, gaps, freqs): one row for each list, or for each range of `width` document numbers.

    Segments keep a row's size bounded however frequent a term is; gaps of a segment start from its base, so that
    no value is carried from one task to another. The filter is an aggregate over counts, joined by term.
    """
    seg = F.floor((F.col("docid") - 1) / F.lit(width)).cast("int") if width else F.lit(0)
    rows = postings.withColumn("seg", seg)
    made = rows.groupBy("term", "seg").agg(F.sort_array(F.collect_list(F.struct("docid", "freq"))).alias("p"))
    if min_df > 1 or multiple > 1:
        before = Window.partitionBy("term").orderBy("seg")
        sized = made.withColumn("_upto", F.sum(F.size("p")).over(before)).withColumn("_df", F.sum(F.size("p")).over(Window.partitionBy("term")))
        keep = F.col("_df") - F.col("_df") % multiple
        cut = F.greatest(F.lit(0), F.least(F.size("p").cast("long"), keep - F.col("_upto") + F.size("p"))).cast("int")
        made = sized.where(F.col("_df") >= min_df).withColumn("p", F.slice("p", F.lit(1), cut)).where(F.size("p") > 0)
    base = F.col("seg").cast("long") * F.lit(width or 0)
    last = F.concat(F.array(base), F.slice(F.col("p.docid"), F.lit(1), F.size("p") - 1))
    return made.select("term", "seg", base.alias("base"), F.size("p").cast("long").alias("n"), F.zip_with("p.docid", last, lambda a, b: a - b).alias("gaps"), F.col("p.freq").alias("freqs"))


def from_lists(lists: DataFrame) -> DataFrame:
    """(term, docid, freq) of lists: running sums by segment."""
    each = lists.select("term", "seg", "base", F.posexplode(F.arrays_zip("gaps", "freqs")).alias("pos", "x"))
    w = Window.partitionBy("term", "seg").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return each.select("term", (F.col("base") + F.sum("x.gaps").over(w)).alias("docid"), F.col("x.freqs").alias("freq"))


def block_summary(postings: DataFrame, block: int = 128) -> DataFrame:
    """Largest document number and count of each block of a list: what lets a query skip it."""
    blocks = positioned(postings).withColumn("block", F.floor((F.col("pos") - 1) / block).cast("long"))
    return blocks.groupBy("term", "block").agg(F.count("*").alias("n"), F.min("docid").alias("min_docid"), F.max("docid").alias("max_docid"), F.max("freq").alias("max_freq"))


def collection(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(term, docid, freq) of one of the collections on the given tables; docids follow each collection's own order."""
    read = lambda t: read_table(spark, sf_dir, t)
    by_key = lambda df, term, key, freq=None: df.select(F.col(term).cast("string").alias("term"), (F.col(key) + 1).cast("long").alias("docid"), *([freq.cast("long").alias("freq")] if freq is not None else [])).groupBy("term", "docid").agg((F.sum("freq") if freq is not None else F.count("*")).alias("freq"))
    if name == "documents":
        return build_postings(assign_docids(read("documents").select("source", "doc_id", "text"), ["source", "doc_id"]), tokens(F.col("text")))
    if name == "documents_natural":
        return build_postings(read("documents").select((F.col("doc_id") + 1).alias("docid"), "text"), tokens(F.col("text")))
    if name == "pages":
        return build_postings(assign_docids(read("pages"), ["url", "page_id"]), tokens(strip_tags(F.col("html"))))
    if name == "turns":
        return build_postings(assign_docids(read("conversations"), ["conv_id", "turn"]), tokens(F.col("text")))
    if name == "benchmark":
        return build_postings(assign_docids(read("benchmark"), ["item_id"]), tokens(F.col("text")))
    if name == "lineitem":
        return by_key(read("lineitem"), "l_suppkey", "l_orderkey")
    if name == "lineitem_parts":
        return by_key(read("lineitem"), "l_partkey", "l_orderkey")
    if name == "lineitem_quantity":
        return by_key(read("lineitem"), "l_suppkey", "l_orderkey", F.col("l_quantity"))
    if name == "orders":
        return by_key(read("orders"), "o_orderpriority", "o_orderkey")
    if name == "customers":
        return by_key(read("orders"), "o_custkey", "o_orderkey")
    if name == "events":
        return assign_docids(read("events").select("ts", "event_id", "event_type"), ["ts", "event_id"]).select(F.col("event_type").alias("term"), "docid", F.lit(1).cast("long").alias("freq"))
    if name == "users":
        return assign_docids(read("events").select("ts", "event_id", "user_id"), ["ts", "event_id"]).select(F.col("user_id").cast("string").alias("term"), "docid", F.lit(1).cast("long").alias("freq"))
    if name == "parts":
        return by_key(read("part"), "p_brand", "p_partkey", F.col("p_size"))
    if name == "vectors":
        each = read("embeddings").select((F.col("vec_id") + 1).alias("docid"), F.posexplode("embedding").alias("pos", "x"))
        signed = F.round(F.col("x") * 100).cast("long")
        zigzag = F.when(signed >= 0, signed * 2).otherwise(-signed * 2 - 1) + 1
        return each.select(F.col("pos").cast("string").alias("term"), "docid", zigzag.alias("freq"))
    raise ValueError(f"no such collection: {name}")
