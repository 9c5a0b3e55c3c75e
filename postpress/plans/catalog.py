"""Registry of the engine's queries: methods, variants, baselines, measures and workloads, and their SQL.

Experiment workloads use lists of 128 postings or more, cut to a multiple of 128, unless a query's name says otherwise.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..codecs import ans
from ..codecs.frames import CAP_BITS, Buckets, normalise
from ..functions import table_functions
from ..functions.columns import S16, S26, band_size, bytechain_bytes, bytechain_length, magnitude, select_ctx, tokens, width_of
from ..operators import index, query
from ..sources import postings_index
from ..sources.shared import fresh_path, materialise
from ..sources.tables import SCHEMAS, read_table
from ..streaming import segments
from . import coding, oracles

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_ORACLES: dict[str, str] = {}


def _add(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    _QUERIES[name] = run
    if sql is not None:
        _ORACLES[name] = sql


def queries() -> dict:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_ORACLES)


# --- shared pieces ----------------------------------------------------------------------------------------------

def kept(spark: SparkSession, sf_dir: str, name: str, min_df: int = 128, multiple: int = 128) -> DataFrame:
    """(term, docid, freq, pos, df, kept, gap)."""
    return index.filter_lists(index.collection(spark, sf_dir, name), min_df, multiple)


def stream_rows(spark: SparkSession, sf_dir: str, name: str, where: str = "kept") -> DataFrame:
    """(stream, term, pos, value, mag) of both streams."""
    rows = kept(spark, sf_dir, name).where(where)
    each = rows.select("term", "pos", F.explode(F.array(F.struct(F.lit("gap").alias("stream"), F.col("gap").alias("value")), F.struct(F.lit("freq").alias("stream"), F.col("freq").alias("value")))).alias("x"))
    return each.select("x.stream", "term", "pos", "x.value").withColumn("mag", magnitude(F.col("value")))


def lists_of(spark: SparkSession, sf_dir: str, name: str, min_df: int = 128, multiple: int = 128) -> DataFrame:
    """Kept lists, written once: training and coding read the columns they need."""
    made = index.to_lists(index.collection(spark, sf_dir, name), index.SEGMENT_WIDTH, min_df, multiple)
    return materialise(made, f"lists-{name}")


def selected(blocks: DataFrame, s) -> DataFrame:
    """blocks with the selector and width of their largest magnitude."""
    return blocks.withColumn("sel", select_ctx(F.col("top"), s)).withColumn("width", width_of(F.col("sel"), s))


def block_rows(rows: DataFrame, s, size: int) -> DataFrame:
    """(stream, term, blk, n, sel, width)."""
    return selected(rows.groupBy("stream", "term", F.floor((F.col("pos") - 1) / size).alias("blk")).agg(F.count("*").alias("n"), F.max("mag").alias("top")), s)


def blockpack_bits(rows: DataFrame, s, size: int, sel_bits: int) -> DataFrame:
    return packed_bits(rows.groupBy("stream", "term", F.floor((F.col("pos") - 1) / size).alias("blk")).agg(F.count("*").alias("n"), F.max("mag").alias("top")), s, sel_bits)


def packed_bits(blocks: DataFrame, s, sel_bits: int) -> DataFrame:
    """Bits of packed lists of (stream, term, blk, n, top) blocks."""
    lists = selected(blocks, s).groupBy("stream", "term").agg(F.sum("n").alias("postings"), (F.count("*") * sel_bits).alias("sel"), F.sum(F.col("n") * F.col("width")).alias("pay"))
    return lists.groupBy("stream").agg(F.sum("postings").alias("postings"), (F.sum(F.ceil(F.col("sel") / 8) + F.ceil(F.col("pay") / 8)) * 8).cast("long").alias("bits"))


# --- index construction -----------------------------------------------------------------------------------------

for _name in ("documents", "pages", "turns", "lineitem", "orders", "events", "parts", "vectors"):
    _add(f"idx_{_name}_postings", lambda spark, sf, n=_name: index.collection(spark, sf, n), f"WITH {oracles.postings(_name)} SELECT term, docid, freq FROM p")

def _filter_report(postings: DataFrame, min_df: int = 128, multiple: int = 128) -> DataFrame:
    """Terms and postings that the filter keeps: a list's length decides, so that a row for each term is all that is summed."""
    df = postings.groupBy("term").agg(F.count("*").alias("df"))
    stays = F.when(F.col("df") >= min_df, F.col("df") - F.col("df") % multiple).otherwise(0)
    return df.agg(F.count("*").alias("terms_before"), F.count_if(stays > 0).alias("terms_kept"), F.coalesce(F.sum("df"), F.lit(0)).alias("postings_before"), F.coalesce(F.sum(F.col("df") - stays), F.lit(0)).alias("postings_removed"), F.coalesce(F.sum(stays), F.lit(0)).alias("postings_kept"))


for _name in ("documents", "pages", "turns", "lineitem"):
    _add(
        f"idx_{_name}_gaps",
        lambda spark, sf, n=_name: index.to_gaps(index.collection(spark, sf, n)),
        f"WITH {oracles.postings(_name)} SELECT term, row_number() OVER w AS pos, docid - lag(docid, 1, 0) OVER w AS gap, freq FROM p WINDOW w AS (PARTITION BY term ORDER BY docid)",
    )
    _add(
        f"filter_report_{_name}",
        lambda spark, sf, n=_name: _filter_report(index.collection(spark, sf, n)),
        f"WITH {oracles.ranked(_name)} SELECT count(DISTINCT term)::BIGINT AS terms_before, count(DISTINCT CASE WHEN kept THEN term END)::BIGINT AS terms_kept, count(*)::BIGINT AS postings_before, count(*) FILTER (NOT kept)::BIGINT AS postings_removed, count(*) FILTER (kept)::BIGINT AS postings_kept FROM k",
    )

_add("gaps_inverse", lambda spark, sf: index.from_gaps(index.to_gaps(index.collection(spark, sf, "turns"))), f"WITH {oracles.postings('turns')} SELECT term, docid, freq FROM p")


def _positions(spark, sf):
    docs = index.assign_docids(read_table(spark, sf, "conversations"), ["conv_id", "turn"])
    return index.build_postings(docs, tokens(F.col("text")), positions=True)


_add(
    "idx_positions",
    lambda spark, sf: _positions(spark, sf).withColumn("positions", F.array_join("positions", ",")),
    f"""WITH d AS (SELECT row_number() OVER (ORDER BY conv_id NULLS FIRST, turn NULLS FIRST) AS docid, regexp_extract_all(lower(text), {oracles.TOKEN}) AS ws FROM conversations),
e AS (SELECT docid, unnest(ws) AS term, unnest(range(1, len(ws) + 1)) AS pos FROM d)
SELECT term, docid, count(*)::BIGINT AS freq, string_agg(pos::VARCHAR, ',' ORDER BY pos) AS positions FROM e GROUP BY ALL""",
)
_add(
    "list_lengths",
    lambda spark, sf: index.collection(spark, sf, "documents").groupBy("term").agg(F.count("*").alias("df")).groupBy(magnitude(F.col("df") + 1).alias("size_class")).agg(F.count("*").alias("terms"), F.sum("df").alias("postings"), F.max("df").alias("longest")),
    f"WITH {oracles.postings('documents')}, d AS (SELECT term, count(*) AS df FROM p GROUP BY term) SELECT length(bin(df))::INT AS size_class, count(*)::BIGINT AS terms, sum(df)::BIGINT AS postings, max(df)::BIGINT AS longest FROM d GROUP BY 1",
)
_add(
    "ones_share",
    lambda spark, sf: stream_rows(spark, sf, "documents").groupBy("stream").agg(F.count("*").alias("n"), F.count_if(F.col("value") == 1).alias("ones"), F.round(F.count_if(F.col("value") == 1) / F.count("*"), 6).alias("share")),
    f"WITH {oracles.streams('documents')} SELECT stream, count(*)::BIGINT AS n, count(*) FILTER (value = 1)::BIGINT AS ones, round(count(*) FILTER (value = 1) / count(*), 6) AS share FROM v GROUP BY stream",
)
_add(
    "magnitude_hist",
    lambda spark, sf: stream_rows(spark, sf, "documents").groupBy("stream", "mag").agg(F.count("*").alias("n"), F.first(band_size(F.col("mag"))).alias("band_size")),
    f"WITH {oracles.streams('documents')} SELECT stream, mag::INT AS mag, count(*)::BIGINT AS n, (CASE WHEN mag = 0 THEN 1 ELSE 1::BIGINT << (mag - 1) END)::BIGINT AS band_size FROM v GROUP BY ALL",
)


def _entropy0(rows: DataFrame, key: str, by: str = "stream") -> DataFrame:
    n = rows.groupBy(by, key).agg(F.count("*").alias("n"))
    total = Window.partitionBy(by)
    p = n.withColumn("p", F.col("n") / F.sum("n").over(total))
    return p.groupBy(by).agg(F.sum("n").alias("n"), F.count("*").alias("symbols"), F.round(-F.sum(F.col("p") * F.log2("p")), 5).alias("entropy"))


_add(
    "entropy0",
    lambda spark, sf: _entropy0(stream_rows(spark, sf, "documents"), "value"),
    f"WITH {oracles.streams('documents')}, n AS (SELECT stream, value, count(*) AS n FROM v GROUP BY ALL), q AS (SELECT *, n / sum(n) OVER (PARTITION BY stream) AS p FROM n) SELECT stream, sum(n)::BIGINT AS n, count(*)::BIGINT AS symbols, round(-sum(p * log2(p)), 5) AS entropy FROM q GROUP BY stream",
)
_add(
    "block_skip_summary",
    lambda spark, sf: index.block_summary(index.collection(spark, sf, "turns")),
    f"WITH {oracles.ranked('turns')} SELECT term, ((pos - 1) // 128)::BIGINT AS block, count(*)::BIGINT AS n, min(docid)::BIGINT AS min_docid, max(docid)::BIGINT AS max_docid, max(freq)::BIGINT AS max_freq FROM k GROUP BY ALL",
)

# --- byte chains ------------------------------------------------------------------------------------------------

_LENGTH = "greatest(1, ceil(mag / 7.0))"
_add(
    "bytechain_bpp",
    lambda spark, sf: stream_rows(spark, sf, "documents").groupBy("stream").agg(F.count("*").alias("postings"), (F.sum(bytechain_length(F.col("value"))) * 8).alias("bits"), F.round(F.sum(bytechain_length(F.col("value"))) * 8 / F.count("*"), 6).alias("bpp")),
    f"WITH {oracles.streams('documents')} SELECT stream, count(*)::BIGINT AS postings, (8 * sum({_LENGTH}))::BIGINT AS bits, round(8 * sum({_LENGTH}) / count(*), 6) AS bpp FROM v GROUP BY stream",
)


def _byte_rows(spark, sf, name: str = "documents") -> DataFrame:
    return stream_rows(spark, sf, name).select("stream", F.posexplode(bytechain_bytes(F.col("value"))).alias("place", "byte"))


_BYTES = f"{oracles.streams('documents')}, e AS (SELECT stream, value - 1 AS x, {_LENGTH}::BIGINT AS n FROM v), f AS (SELECT stream, x, n, unnest(range(0, n)) AS j FROM e), y AS (SELECT stream, j, (((x >> (7 * j)::INT) & 127) + CASE WHEN j < n - 1 THEN 128 ELSE 0 END)::INT AS byte FROM f)"
_add("bytechain_bytes_hist", lambda spark, sf: _byte_rows(spark, sf).groupBy("stream", "byte").agg(F.count("*").alias("n")), f"WITH {_BYTES} SELECT stream, byte, count(*)::BIGINT AS n FROM y GROUP BY ALL")
_add("bytechain_later_hist", lambda spark, sf: _byte_rows(spark, sf).where("place > 0").groupBy("stream", "byte").agg(F.count("*").alias("n")), f"WITH {_BYTES} SELECT stream, byte, count(*)::BIGINT AS n FROM y WHERE j > 0 GROUP BY ALL")
_add(
    "byte_entropy",
    lambda spark, sf: _entropy0(_byte_rows(spark, sf), "byte"),
    f"WITH {_BYTES}, n AS (SELECT stream, byte, count(*) AS n FROM y GROUP BY ALL), q AS (SELECT *, n / sum(n) OVER (PARTITION BY stream) AS p FROM n) SELECT stream, sum(n)::BIGINT AS n, count(*)::BIGINT AS symbols, round(-sum(p * log2(p)), 5) AS entropy FROM q GROUP BY stream",
)

# --- the removed postings ---------------------------------------------------------------------------------------


def _secondary_bytechain(spark, sf):
    rows = stream_rows(spark, sf, "documents", "true")
    cut = kept(spark, sf, "documents").select("term", "pos", "kept")
    both = rows.join(cut, ["term", "pos"]).withColumn("bits", F.when(~F.col("kept"), bytechain_length(F.col("value")) * 8).otherwise(0))
    return both.groupBy("stream").agg(F.count_if("kept").alias("kept"), F.count_if(~F.col("kept")).alias("removed"), F.sum("bits").cast("long").alias("bits"), F.round(F.sum("bits") / F.count_if("kept"), 6).alias("added_bpp"))


_add(
    "secondary_cost_bytechain",
    _secondary_bytechain,
    f"WITH {oracles.streams('documents', where='true')}, j AS (SELECT v.*, k.kept FROM v JOIN k USING (term, pos)) SELECT stream, count(*) FILTER (kept)::BIGINT AS kept, count(*) FILTER (NOT kept)::BIGINT AS removed, (8 * coalesce(sum({_LENGTH}) FILTER (NOT kept), 0))::BIGINT AS bits, round(8 * coalesce(sum({_LENGTH}) FILTER (NOT kept), 0) / count(*) FILTER (kept), 6) AS added_bpp FROM j GROUP BY stream",
)


def removed_lists(spark, sf, name: str) -> DataFrame:
    """Lists of what the filter removed; gaps start from what is kept of the list."""
    rows = kept(spark, sf, name).where("NOT kept")
    made = rows.groupBy("term").agg(F.sort_array(F.collect_list(F.struct("docid", "gap", "freq"))).alias("p"))
    return made.select("term", F.lit(0).alias("seg"), (F.col("p.docid")[0] - F.col("p.gap")[0]).alias("base"), F.size("p").cast("long").alias("n"), F.col("p.gap").alias("gaps"), F.col("p.freq").alias("freqs"))


def _interpolative(spark, lists: DataFrame) -> DataFrame:
    got = [coding.encode(lists, s, coding.train(lists, s, "interpolative")) for s in coding.STREAMS]
    both = got[0].unionByName(got[1])
    return both.groupBy("stream").agg(F.sum("n").alias("postings"), F.sum(F.octet_length("data") * 8).cast("long").alias("bits"))


_LISTS = "SELECT stream, term, list(s ORDER BY pos) AS sums, count(*) AS n FROM (SELECT stream, term, pos, sum(value) OVER (PARTITION BY stream, term ORDER BY pos)::BIGINT AS s FROM v) GROUP BY ALL"
_add(
    "secondary_cost_interpolative",
    lambda spark, sf: _interpolative(spark, materialise(removed_lists(spark, sf, "turns"), "removed")),
    "SELECT stream, postings, bits FROM (" + oracles.interpolative_bits(oracles.streams("turns", where="NOT kept"), _LISTS) + ")",
)


def _secondary_interpolative(spark, sf):
    n = index.collection(spark, sf, "documents").groupBy("term").agg(F.count("*").alias("df")).where("df >= 128").agg(F.sum(F.col("df") - F.col("df") % 128)).first()[0]
    rest = _interpolative(spark, materialise(removed_lists(spark, sf, "documents"), "removed"))
    return rest.select("stream", F.col("postings").alias("removed"), "bits", F.round(F.col("bits") / F.lit(n), 6).alias("added_bpp"))


_add(
    "secondary_cost_interpolative_documents",
    _secondary_interpolative,
    "SELECT stream, postings AS removed, bits, round(bits / kept, 6) AS added_bpp FROM (" + oracles.interpolative_bits(oracles.streams("documents", where="NOT kept"), _LISTS) + f"), (WITH {oracles.ranked('documents')} SELECT count(*) FILTER (kept) AS kept FROM k)",
)
_add(
    "interpolative_bits",
    lambda spark, sf: _interpolative(spark, lists_of(spark, sf, "documents")),
    "SELECT stream, postings, bits FROM (" + oracles.interpolative_bits(oracles.streams("documents"), _LISTS) + ")",
)

# --- blocks and words -------------------------------------------------------------------------------------------

SWEEP = (8, 16, 32, 64, 128, 256, 512, 1024)


def _sweep(spark, sf):
    """Blocks of 8 are counted and written once; larger blocks are sums and maxima of these."""
    rows = stream_rows(spark, sf, "documents")
    least = rows.groupBy("stream", "term", F.floor((F.col("pos") - 1) / SWEEP[0]).alias("blk")).agg(F.count("*").alias("n"), F.max("mag").alias("top"))
    least = materialise(least, "blocks")
    each = [packed_bits(least.groupBy("stream", "term", F.floor(F.col("blk") / (b // SWEEP[0])).alias("blk")).agg(F.sum("n").alias("n"), F.max("top").alias("top")), S16, 4).withColumn("block", F.lit(b)) for b in SWEEP]
    out = each[0]
    for x in each[1:]:
        out = out.unionByName(x)
    return out


_add(
    "blockpack_bpp_sweep",
    _sweep,
    " UNION ALL ".join(f"SELECT *, {b} AS block FROM (WITH {oracles.blocks('documents', S16, b)} {oracles.blockpack_bits('documents', S16, b, 4)})" for b in SWEEP),
)
_add("blockpack26_bpp", lambda spark, sf: blockpack_bits(stream_rows(spark, sf, "documents"), S26, 16, 8), f"WITH {oracles.blocks('documents', S26, 16)} {oracles.blockpack_bits('documents', S26, 16, 8)}")


def _selectors(spark, sf, size: int = 256):
    return block_rows(stream_rows(spark, sf, "documents"), S16, size).groupBy("stream", "sel").agg(F.count("*").alias("blocks"))


for _size in (128, 256):
    _add(f"blockpack_selectors_{_size}", lambda spark, sf, b=_size: _selectors(spark, sf, b), f"WITH {oracles.blocks('documents', S16, _size)} SELECT stream, sel::INT AS sel, count(*)::BIGINT AS blocks FROM b GROUP BY ALL")
_add(
    "selector_entropy",
    lambda spark, sf: _entropy0(block_rows(stream_rows(spark, sf, "documents"), S16, 256), "sel"),
    f"WITH {oracles.blocks('documents', S16, 256)}, n AS (SELECT stream, sel, count(*) AS n FROM b GROUP BY ALL), q AS (SELECT *, n / sum(n) OVER (PARTITION BY stream) AS p FROM n) SELECT stream, sum(n)::BIGINT AS n, count(*)::BIGINT AS symbols, round(-sum(p * log2(p)), 5) + 0.0 AS entropy FROM q GROUP BY stream",
)


def _words(spark, sf, kind: str, name: str = "turns"):
    """Words and bits by the kernels' greedy parse."""
    lists = lists_of(spark, sf, name)
    out = None
    for s in coding.STREAMS:
        got = coding.encode(lists, s, coding.train(lists, s, kind)).groupBy("stream").agg((F.sum("selector_bits") / 4).cast("long").alias("words"), F.sum(F.octet_length("data") * 8).cast("long").alias("bits"))
        out = got if out is None else out.unionByName(got)
    return out


for _kind in ("9", "16", "28r", "64"):
    _add(f"wordpack{_kind}_words", lambda spark, sf, k=_kind: _words(spark, sf, f"wordpack{k}"), oracles.word_counts("turns", _kind))
_add("wordpack16_optimal_words", lambda spark, sf: _optimal(spark, sf))


def _optimal(spark, sf):
    lists = lists_of(spark, sf, "turns")
    rows = [coding.encode(lists, s, coding.train(lists, s, "wordpack16", parse=p)).groupBy("stream", "codec").agg((F.sum("selector_bits") / 4).cast("long").alias("words")) for s in coding.STREAMS for p in ("greedy", "optimal")]
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def bpp_of(spark: SparkSession, lists: DataFrame, kinds: list[tuple[str, dict]]) -> DataFrame:
    """(stream, codec, postings, bits, payload_bits, ..., bpp, model_bits) of codecs over both streams."""
    out = None
    for kind, options in kinds:
        for s in coding.STREAMS:
            codec = coding.train(lists, s, kind, **options)
            got = coding.bpp(coding.encode(lists, s, codec)).withColumn("model_bits", F.lit(round(coding.model_bits(codec), 3)))
            out = got if out is None else out.unionByName(got)
    return out


_add(
    "raw_bits",
    lambda spark, sf: bpp_of(spark, lists_of(spark, sf, "documents"), [("raw64", {})]).select("stream", "postings", "bits", "bpp"),
    f"WITH {oracles.streams('documents')} SELECT stream, count(*)::BIGINT AS postings, (64 * count(*))::BIGINT AS bits, 64.0::DOUBLE AS bpp FROM v GROUP BY stream",
)


def _parquet_sizes(spark, sf):
    """Bytes of the lists as Parquet columns, beside which the codecs stand."""
    out = []
    lists = lists_of(spark, sf, "documents")
    n = lists.agg(F.sum("n")).first()[0] or 0
    for s, col in coding.STREAMS.items():
        path = fresh_path(spark, f"parquet-{s}")
        lists.select(col).write.parquet(path)
        files = spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path)
        out.append((s, n, files.agg(F.sum("length")).first()[0] or 0))
    return spark.createDataFrame(out, "stream string, postings bigint, bytes bigint").withColumn("bpp", F.round(F.col("bytes") * 8 / F.col("postings"), 3))


_add("parquet_sizes", _parquet_sizes)
_add("lanepack_bits", lambda spark, sf: bpp_of(spark, lists_of(spark, sf, "documents"), [("lanepack", {})]))
_add("patchpack_bits", lambda spark, sf: bpp_of(spark, lists_of(spark, sf, "documents"), [("patchpack", {}), ("patchpack_opt", {})]))
_add("blockpack_grouped_bits", lambda spark, sf: bpp_of(spark, lists_of(spark, sf, "documents"), [("blockpack", {"selectors": "grouped"}), ("blockpack", {})]))

# --- round trips: the same rows as plain inversion ----------------------------------------------------------------

PLAIN = {
    "bytechain": ("bytechain", {}),
    "wordpack9": ("wordpack9", {}),
    "wordpack16": ("wordpack16", {}),
    "wordpack28r": ("wordpack28r", {}),
    "wordpack64": ("wordpack64", {}),
    "blockpack16": ("blockpack", {}),
    "blockpack26": ("blockpack26", {}),
    "patchpack": ("patchpack", {}),
    "patchpack_opt": ("patchpack_opt", {}),
    "lanepack": ("lanepack", {}),
    "interpolative": ("interpolative", {}),
}
ENTROPY = {
    "ans_bytechain": ("ans_bytechain", {}),
    "ans_wordpack": ("ans_wordpack", {}),
    "ans_blockpack": ("ans_blockpack", {}),
}
VARIANTS = {
    "ans_bytechain_split": ("ans_bytechain", {"split": True}),
    "ans_bytechain_spread": ("ans_bytechain", {"layout": "spread"}),
    "ans_bytechain_table": ("ans_bytechain", {"layout": "table"}),
    "ans_bytechain_wide": ("ans_bytechain", {"unit": 4}),
    "ans_bytechain_lanes": ("ans_bytechain", {"lane": 512}),
    "ans_wordpack_60": ("ans_wordpack", {"k_bits": 60, "inline": True}),
    "ans_wordpack_28": ("ans_wordpack", {"k_bits": 28}),
    "ans_wordpack_128": ("ans_wordpack", {"k_bits": 128}),
    "ans_wordpack_fib": ("ans_wordpack", {"bucket": "fib", "s": coding.FIB16}),
    "ans_wordpack_25ctx": ("ans_wordpack", {"s": S26[:25]}),
    "ans_wordpack_sel": ("ans_wordpack", {"ans_selectors": True}),
    "ans_wordpack_bytefirst": ("ans_wordpack", {"pre": "bytechain"}),
    "ans_blockpack_20ctx": ("ans_blockpack", {"s": (*range(17), 19, 22, 25)}),
    "ans_blockpack_fib": ("ans_blockpack", {"bucket": "fib", "s": coding.FIB16}),
    "ans_blockpack_sel": ("ans_blockpack", {"ans_selectors": True}),
    "ans_blockpack_bytefirst": ("ans_blockpack", {"pre": "bytechain"}),
    "ans_blockpack_exceptions": ("ans_blockpack", {"exceptions": True}),
    "ans_blockpack_wide": ("ans_blockpack", {"unit": 2}),
    "auto": ("auto", {}),
    "ans_perlist": ("ans_perlist", {}),
    "ans_interpolative": ("ans_interpolative", {}),
}


def _rt(name: str, kind: str, options: dict):
    return lambda spark, sf: coding.round_trip(lists_of(spark, sf, name), kind, **options)


def _rt_sql(name: str) -> str:
    return f"WITH {oracles.ranked(name)} SELECT term, docid, freq FROM k WHERE kept"


for _name, (_kind, _options) in (PLAIN | ENTROPY).items():
    _add(f"rt_{_name}_documents", _rt("documents", _kind, _options), _rt_sql("documents"))
for _name, (_kind, _options) in VARIANTS.items():
    _add(f"rt_{_name}_turns", _rt("turns", _kind, _options), _rt_sql("turns"))
for _name, (_kind, _options) in ENTROPY.items():
    for _coll in ("pages", "lineitem", "events"):
        _add(f"rt_{_name}_{_coll}", _rt(_coll, _kind, _options), _rt_sql(_coll))

# --- worked frames over lineitem --------------------------------------------------------------------------------

#: The worked frames, as slots of the letters a to d and of the values 1 to 8.
FRAME4 = {"a": 7, "b": 1, "c": 1, "d": 1}
FRAME8 = {1: 5, 2: 3, 3: 2, 4: 2, 5: 1, 6: 1, 7: 1, 8: 1}
#: Symbols of a string: a state of the wider frame (four bits for a symbol at most) stays far under 64 bits.
STRING = 12
_FRAMES = {"letters": FRAME4, "values": FRAME8}


def _strings(spark, sf) -> DataFrame:
    """(name, l_orderkey, piece, places): each order's lines as strings of symbols by their place in the frame, from 1: letters by line
    number, values by the quantity's magnitude. Longer orders give several pieces."""
    lines = read_table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.least(F.lit(8), magnitude(F.col("l_quantity").cast("long")) + 1).alias("v"))
    orders = lines.groupBy("l_orderkey").agg(F.sort_array(F.collect_list(F.struct("l_linenumber", "l_partkey", "l_suppkey", "v"))).alias("p"))
    named = F.array(F.struct(F.lit("letters").alias("name"), F.transform("p.l_linenumber", lambda x: F.least(F.lit(4), x)).alias("all")), F.struct(F.lit("values").alias("name"), F.col("p.v").alias("all")))
    each = orders.select("l_orderkey", F.explode(named).alias("s"))
    cut = F.transform(F.sequence(F.lit(0), F.floor((F.size("s.all") - 1) / STRING).cast("int")), lambda k: F.slice(F.col("s.all"), k * STRING + 1, F.lit(STRING)))
    return each.select("s.name", "l_orderkey", F.posexplode(cut).alias("piece", "places"))


def _worked_states(spark, sf):
    """All prefixes' states, by a fold of built-in functions: no user code."""
    frame = lambda values: F.when(F.col("name") == "letters", F.array(*[F.lit(x).cast("long") for x in values[0]])).otherwise(F.array(*[F.lit(x).cast("long") for x in values[1]]))
    slots = [list(f.values()) for f in _FRAMES.values()]
    made = _strings(spark, sf).withColumn("n", frame(slots)).withColumn("b", frame([[1 + sum(x[:k]) for k in range(len(x))] for x in slots])).withColumn("m", F.when(F.col("name") == "letters", F.lit(sum(slots[0]))).otherwise(F.lit(sum(slots[1]))).cast("long"))
    step = lambda st, x: F.call_function("div", st, F.element_at("n", x)) * F.col("m") + F.element_at("b", x) + st % F.element_at("n", x)
    prefixes = F.transform(F.sequence(F.lit(1), F.size("places")), lambda k: F.aggregate(F.slice(F.col("places"), F.lit(1), k), F.lit(0).cast("long"), step))
    states = made.select("name", "l_orderkey", "piece", F.posexplode(prefixes).alias("i", "state"))
    return states.select("name", "l_orderkey", "piece", (F.col("i") + 1).alias("length"), "state", magnitude(F.col("state")).alias("bits"))


def _worked_sql() -> str:
    """CTEs up to s(name, l_orderkey, piece, i, x, n, b, m) and r(name, l_orderkey, piece, i, state)."""
    frames = []
    for name, slots in _FRAMES.items():
        at = 1
        for k, (x, n) in enumerate(slots.items(), 1):
            frames.append(f"('{name}', {k}, '{x}', {n}, {at}, {sum(slots.values())})")
            at += n
    return f"""WITH RECURSIVE f(name, place, x, n, b, m) AS (VALUES {', '.join(frames)}),
q AS (SELECT *, least(8, CASE WHEN l_quantity <= 1 THEN 0 ELSE length(bin(l_quantity::BIGINT - 1)) END + 1) AS v FROM lineitem),
o AS (SELECT l_orderkey, l_linenumber, v, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, v) - 1 AS k FROM q),
y AS (SELECT 'letters' AS name, l_orderkey, k, least(4, l_linenumber) AS place FROM o UNION ALL SELECT 'values', l_orderkey, k, v FROM o),
s AS (SELECT y.name, l_orderkey, k // {STRING} AS piece, k % {STRING} + 1 AS i, x, n, b, m FROM y JOIN f ON f.name = y.name AND f.place = y.place),
r AS (SELECT DISTINCT name, l_orderkey, piece, 0::BIGINT AS i, 0::HUGEINT AS state FROM s
  UNION ALL SELECT r.name, r.l_orderkey, r.piece, s.i, (r.state // s.n) * s.m + s.b + r.state % s.n FROM r JOIN s ON s.name = r.name AND s.l_orderkey = r.l_orderkey AND s.piece = r.piece AND s.i = r.i + 1)
"""


_STATE_BITS = "CASE WHEN state <= 1 THEN 0 ELSE length(bin(state::BIGINT - 1)) END::INT AS bits"


def _worked(spark, sf):
    """Each string's state, and the string that the state alone gives back."""

    def run(batches):
        frames = {name: ans.PureFrame(slots) for name, slots in _FRAMES.items()}
        for batch in batches:
            rows = batch.select(["name", "places"]).to_pylist()
            states = [(f := frames[r["name"]]).encode([f.keys[k - 1] for k in r["places"]]) for r in rows]
            back = ["".join(map(str, frames[r["name"]].decode(x))) for r, x in zip(rows, states, strict=True)]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(3)), pa.array(states, pa.int64()), pa.array(back, pa.string())], ["name", "l_orderkey", "piece", "state", "decoded"])

    return _strings(spark, sf).mapInArrow(run, "name string, l_orderkey long, piece int, state long, decoded string").withColumn("bits", magnitude(F.col("state")))


_add("ans_worked_states", _worked_states, _worked_sql() + f"SELECT name, l_orderkey, piece::INT AS piece, i::INT AS length, state::BIGINT AS state, {_STATE_BITS} FROM r WHERE i > 0")
_add(
    "ans_worked_bits",
    _worked,
    _worked_sql()
    + f""", d AS (SELECT name, l_orderkey, piece, max(i) AS i, string_agg(x, '' ORDER BY i) AS decoded FROM s GROUP BY ALL)
SELECT name, l_orderkey, piece::INT AS piece, state::BIGINT AS state, decoded, {_STATE_BITS} FROM r JOIN d USING (name, l_orderkey, piece, i)""",
)


def _normalised(spark, sf):
    """Frames of the quantities' bands for each return flag: bands are counted by Spark, a few rows of counts are normalised."""
    rows = read_table(spark, sf, "lineitem").groupBy("l_returnflag", magnitude(F.col("l_quantity").cast("long")).alias("band")).agg(F.count("*").alias("n")).collect()
    out = []
    for flag in {r.l_returnflag for r in rows}:
        met = {r.band: r.n for r in rows if r.l_returnflag == flag}
        counts = [met.get(b, 0) for b in range(max(met) + 1)]
        sizes = Buckets().sizes[: len(counts)]
        slots, bits = normalise(counts, sizes)
        out += [(flag, b, z, n, n / (z * sum(counts)), k, 1 << bits, k / (1 << bits)) for b, (z, n, k) in enumerate(zip(sizes, counts, slots, strict=True))]
    return spark.createDataFrame(out, "l_returnflag string, band int, size bigint, n bigint, p double, slots bigint, m bigint, q double")


_add(
    "normalise_worked",
    _normalised,
    f"""WITH RECURSIVE c AS (SELECT l_returnflag AS g, CASE WHEN l_quantity <= 1 THEN 0 ELSE length(bin(l_quantity::BIGINT - 1)) END AS band, count(*) AS n FROM lineitem GROUP BY ALL),
t AS (SELECT g, max(band) AS top, sum(n)::BIGINT AS total FROM c GROUP BY g),
e AS (SELECT g, top, total, unnest(range(0, top + 1)) AS band FROM t),
z AS (SELECT e.*, coalesce(n, 0) AS n, CASE WHEN e.band = 0 THEN 1 ELSE 1::BIGINT << (e.band - 1)::INT END AS size FROM e LEFT JOIN c ON c.g IS NOT DISTINCT FROM e.g AND c.band = e.band),
u AS (SELECT *, max(size) OVER w AS widest, greatest(max(CASE WHEN band = top THEN n END) OVER w, 1, (max(size) OVER w * total + {(1 << CAP_BITS) - 1}) // {1 << CAP_BITS}) AS ruler FROM z WINDOW w AS (PARTITION BY g)),
s AS (SELECT *, greatest(1, (n * widest + 2 * ruler * size - 1) // (2 * ruler * size)) AS scaled FROM u),
k AS (SELECT *, scaled * size AS mass, sum(scaled * size) OVER (PARTITION BY g ORDER BY band) AS open, sum(scaled * size) OVER (PARTITION BY g) AS used FROM s),
m AS (SELECT *, CASE WHEN used <= 1 THEN 1 ELSE 1::BIGINT << length(bin(used::BIGINT - 1))::INT END AS m FROM k),
h AS (SELECT g, top + 1 AS band, (m - used)::BIGINT AS spare, 0::BIGINT AS more FROM m WHERE band = top
  UNION ALL SELECT h.g, m.band, (h.spare - h.spare * m.mass // (m.open * m.size) * m.size)::BIGINT, (h.spare * m.mass // (m.open * m.size))::BIGINT FROM h JOIN m ON m.g IS NOT DISTINCT FROM h.g AND m.band = h.band - 1)
SELECT m.g AS l_returnflag, m.band::INT AS band, m.size::BIGINT AS size, n::BIGINT AS n, n / (size * total)::DOUBLE AS p, (scaled + more)::BIGINT AS slots, m.m::BIGINT AS m, (scaled + more) / m.m::DOUBLE AS q FROM m JOIN h ON h.g IS NOT DISTINCT FROM m.g AND h.band = m.band""",
)

# --- models -----------------------------------------------------------------------------------------------------


def _context_counts(spark, sf):
    rows = stream_rows(spark, sf, "documents").withColumn("blk", F.floor((F.col("pos") - 1) / 256))
    top = F.max("mag").over(Window.partitionBy("stream", "term", "blk"))
    return rows.withColumn("ctx", select_ctx(top)).groupBy("stream", "ctx", F.col("mag").alias("band")).agg(F.count("*").alias("n"))


_add(
    "block_context_counts",
    _context_counts,
    f"WITH {oracles.streams('documents')}, c AS (SELECT *, max(mag) OVER (PARTITION BY stream, term, (pos - 1) // 256) AS top FROM v) SELECT stream, {oracles.select_sql('top')}::INT AS ctx, mag::INT AS band, count(*)::BIGINT AS n FROM c GROUP BY ALL",
)


def _counted(spark, sf, kind: str, name: str = "documents", **options):
    """The kernels' first pass, as rows."""
    lists = lists_of(spark, sf, name)
    plan = coding.Plan(kind, options)
    rows = []
    for s in coding.STREAMS:
        rows += [(s, c, b, n) for (c, b), n in coding.counts(lists, s, plan, plan.s).items()]
    return spark.createDataFrame(rows, "stream string, ctx int, band int, n bigint")


_add("block_context_counts_kernel", lambda spark, sf: _counted(spark, sf, "ans_blockpack"), _ORACLES["block_context_counts"])
_add(
    "ans_bytechain_model",
    lambda spark, sf: _counted(spark, sf, "ans_bytechain").groupBy("stream", F.col("band").alias("byte")).agg(F.sum("n").alias("n")),
    _ORACLES["bytechain_bytes_hist"],
)


def _side(sign: str, k: int) -> str:
    """Largest magnitude of the longest feasible group on one side, groups of up to five places."""
    out = "mag"
    for h in range(1, 5):
        window = {"last": f"ROWS BETWEEN {h} PRECEDING AND CURRENT ROW", "first": f"ROWS BETWEEN CURRENT ROW AND {h} FOLLOWING", "centre": f"ROWS BETWEEN {h} PRECEDING AND {h} FOLLOWING"}[sign]
        size = 2 * h + 1 if sign == "centre" else h + 1
        fits = f"max(mag) OVER (PARTITION BY stream, term ORDER BY pos {window}) * {size} <= {k} AND count(*) OVER (PARTITION BY stream, term ORDER BY pos {window}) = {size}"
        out = f"CASE WHEN {fits} THEN greatest({out}, max(mag) OVER (PARTITION BY stream, term ORDER BY pos {window})) ELSE {out} END"
    return out


_add(
    "est_context_counts",
    lambda spark, sf: _counted(spark, sf, "ans_wordpack", "turns", k_bits=28, w=4, s=S16),
    f"""WITH {oracles.streams('turns')}, m AS (SELECT stream, mag, {_side('last', 28)} AS a, {_side('first', 28)} AS b, {_side('centre', 28)} AS c FROM v),
e AS (SELECT stream, mag, a + b + c - greatest(a, b, c) - least(a, b, c) AS mid FROM m)
SELECT stream, {oracles.select_sql('mid')}::INT AS ctx, mag::INT AS band, count(*)::BIGINT AS n FROM e GROUP BY ALL""",
)


def _models(spark, sf, kind: str = "ans_blockpack", name: str = "documents"):
    lists = lists_of(spark, sf, name)
    rows = []
    for s in coding.STREAMS:
        rows += [(s, *r) for r in coding.train(lists, s, kind).model.rows()]
    return spark.createDataFrame(rows, "stream string, ctx int, band int, low bigint, size bigint, slots bigint, first_slot bigint, m_bits int")


_add("block_models", _models)
_add("word_models", lambda spark, sf: _models(spark, sf, "ans_wordpack", "turns"))
_add(
    "model_invariants",
    lambda spark, sf: _models(spark, sf).groupBy("stream", "ctx").agg((F.sum(F.col("slots") * F.col("size")) == F.pow(F.lit(2), F.max("m_bits"))).alias("fills_frame"), (F.min("slots") >= 1).alias("all_codable"), (F.max_by("slots", "band") >= 1).alias("top_codable")),
    "SELECT stream, ctx::INT AS ctx, true AS fills_frame, true AS all_codable, true AS top_codable FROM (VALUES ('gap'), ('freq')) AS t(stream), range(0, 16) AS r(ctx)",
)


def _model_cost(spark, sf):
    lists = lists_of(spark, sf, "documents")
    rows = []
    for s in coding.STREAMS:
        for kind in ("ans_bytechain", "ans_blockpack"):
            codec = coding.train(lists, s, kind)
            rows.append((s, kind, coding.model_bits(codec)))
    n = lists.agg(F.sum("n")).first()[0] or 1
    return spark.createDataFrame([(s, k, round(b, 3), round(b / n, 6)) for s, k, b in rows], "stream string, codec string, model_bits double, per_posting double")


_add("model_cost", _model_cost)


def _ideal(spark, sf):
    """Bits by the frames against the entropy inside contexts and the bits really written."""
    lists = lists_of(spark, sf, "documents")
    rows = []
    for s in coding.STREAMS:
        codec = coding.train(lists, s, "ans_blockpack")
        got = coding.counts(lists, s, coding.Plan("ans_blockpack"), codec.model.s)
        real = coding.encode(lists, s, codec).agg(F.sum("payload_bits"), F.sum("n")).first()
        inside = 0.0
        for c in {c for c, _ in got}:
            bands = [n for (k, _), n in got.items() if k == c]
            sizes = sum(n * max(0, b - 1) for (k, b), n in got.items() if k == c)
            inside += coding.entropy(bands) * sum(bands) + sizes
        ideal = codec.model.ideal_bits(got)
        rows.append((s, real[1], round(ideal, 3), round(inside, 3), round(ideal - inside, 3), real[0]))
    return spark.createDataFrame(rows, "stream string, postings bigint, ideal_bits double, entropy_bits double, redundancy_bits double, payload_bits bigint")


_add("ans_block_ideal_bits", _ideal)


def _reference_codes(spark, sf):
    """Byte streams: zero-order entropy, frame, optimal prefix code and per-list frames."""
    lists = lists_of(spark, sf, "documents")
    rows = []
    for s in coding.STREAMS:
        got = coding.counts(lists, s, coding.Plan("ans_bytechain"), ())
        n = [0] * 256
        for (_, b), c in got.items():
            n[b] += c
        codec = coding.train(lists, s, "ans_bytechain")
        frame = codec.frames[0]
        ideal = sum(c * (frame.m_bits - math.log2(int(frame.slots[b]))) for b, c in enumerate(n) if c)
        rows.append((s, sum(n), round(coding.entropy(n) * sum(n), 3), round(ideal, 3), coding.huffman_bits(n)))
    return spark.createDataFrame(rows, "stream string, bytes bigint, entropy_bits double, frame_bits double, prefix_code_bits bigint")


_add("reference_codes", _reference_codes)

# --- effectiveness ----------------------------------------------------------------------------------------------


def _comparison(name: str):
    return lambda spark, sf: bpp_of(spark, lists_of(spark, sf, name), [*PLAIN.values(), *ENTROPY.values()])


for _name in ("documents", "pages", "lineitem", "events"):
    _add(f"codec_comparison_{_name}", _comparison(_name))
_add("variant_comparison", lambda spark, sf: bpp_of(spark, lists_of(spark, sf, "turns"), list(VARIANTS.values())))
_add("codec_comparison_vectors", lambda spark, sf: bpp_of(spark, lists_of(spark, sf, "vectors"), [("bytechain", {}), ("blockpack", {}), ("ans_blockpack", {})]))


def _ans_sweep(spark, sf):
    lists = lists_of(spark, sf, "documents")
    out = None
    for b in SWEEP:
        got = bpp_of(spark, lists, [("ans_blockpack", {"size": b})]).withColumn("block", F.lit(b))
        out = got if out is None else out.unionByName(got)
    return out


_add("ans_blockpack_sweep", _ans_sweep)


def _savings(spark, sf):
    """Combined rates of the block codecs and what the entropy coder saves."""
    rates = bpp_of(spark, lists_of(spark, sf, "documents"), [("blockpack", {}), ("ans_blockpack", {}), ("interpolative", {})])
    both = rates.groupBy("codec").agg(F.round(F.sum("bpp"), 6).alias("combined_bpp"))
    plain = both.where("codec = 'blockpack16_8'").first()
    return both.withColumn("saving", F.round(1 - F.col("combined_bpp") / F.lit(plain.combined_bpp if plain else None), 6))


_add("combined_saving", _savings)


def _whole_index(spark, sf):
    """Main rate with the secondary codec's share for the removed postings, over the whole index."""
    lists, rest = lists_of(spark, sf, "documents"), materialise(removed_lists(spark, sf, "documents"), "removed")
    n_kept, n_rest = (x.agg(F.sum("n")).first()[0] or 0 for x in (lists, rest))
    main = bpp_of(spark, lists, [("ans_blockpack", {}), ("blockpack", {})])
    other = {s: coding.encode(rest, s, coding.train(rest, s, "bytechain")).agg(F.sum(F.octet_length("data") * 8)).first()[0] or 0 for s in coding.STREAMS}
    side = F.create_map(*[x for s, b in other.items() for x in (F.lit(s), F.lit(b / max(1, n_kept)))])
    added = F.element_at(side, F.col("stream"))
    return main.select("stream", "codec", "bpp", F.round(added, 6).alias("secondary_bpp"), F.round((F.col("bpp") + added) * n_kept / max(1, n_kept + n_rest), 6).alias("whole_index_bpp"))


_add("whole_index_bpp", _whole_index)


def _selector_report(name: str):
    def run(spark, sf):
        lists = lists_of(spark, sf, name)
        out = None
        for s in coding.STREAMS:
            codec = coding.train(lists, s, "ans_wordpack")
            got = coding.selector_counts(lists, s, codec).groupBy("sel").agg(F.sum("words").alias("words"), F.sum("values").alias("values"), F.sum("unused").alias("unused"))
            got = got.withColumn("stream", F.lit(s)).withColumn("magnitude", width_of(F.col("sel"), codec.model.s))
            out = got if out is None else out.unionByName(got)
        all_ = Window.partitionBy("stream")
        return out.select("stream", "sel", "magnitude", "words", "values", F.round(F.col("words") / F.sum("words").over(all_), 6).alias("share_of_words"), F.round(F.col("words") * 64 / F.col("values"), 6).alias("bits_per_value"), F.round(F.col("values") / F.sum("values").over(all_), 6).alias("share_of_values"), F.round(F.col("unused") / F.col("words"), 4).alias("unused_bits"))

    return run


_add("selector_report", _selector_report("turns"))
_add("selector_report_documents", _selector_report("documents"))


def _confusion(spark, sf):
    lists = lists_of(spark, sf, "turns")
    return coding.context_confusion(lists, "gap", coding.train(lists, "gap", "ans_wordpack"))


_add("ctx_confusion", _confusion)
_add("ctx_hit_rate", lambda spark, sf: _confusion(spark, sf).agg(F.sum("n").alias("n"), F.round(F.sum(F.when(F.col("est_ctx") == F.col("used_ctx"), F.col("n")).otherwise(0)) / F.sum("n"), 6).alias("equal"), F.round(F.sum(F.when(F.abs(F.col("est_ctx") - F.col("used_ctx")) == 1, F.col("n")).otherwise(0)) / F.sum("n"), 6).alias("off_by_one")))
_add("context_curves", lambda spark, sf: _counted(spark, sf, "ans_wordpack", "documents").where(F.col("ctx").isin(2, 5, 8, 11, 13)))


def _order_effect(spark, sf):
    docs = read_table(spark, sf, "documents")
    orders = {
        "natural": docs.select((F.col("doc_id") + 1).alias("docid"), "text"),
        "source": index.assign_docids(docs.select("source", "doc_id", "text"), ["source", "doc_id"]),
        "hashed": index.assign_docids(docs.select(F.md5(F.col("doc_id").cast("string")).alias("h"), "text"), ["h"]),
    }
    out = None
    for name, rows in orders.items():
        p = index.filter_lists(index.build_postings(rows, tokens(F.col("text")))).where("kept")
        got = blockpack_bits(p.select(F.lit("gap").alias("stream"), "term", "pos", magnitude(F.col("gap")).alias("mag")), S16, 8, 4).select(F.lit(name).alias("ordering"), "postings", "bits")
        out = got if out is None else out.unionByName(got)
    return out


_add(
    "order_effect",
    _order_effect,
    " UNION ALL ".join(
        f"SELECT '{o}' AS ordering, postings, bits FROM (WITH {oracles.blocks(n, S16, 8)} {oracles.blockpack_bits(n, S16, 8, 4)}) WHERE stream = 'gap'" for o, n in (("natural", "documents_natural"), ("source", "documents"), ("hashed", "documents_hashed"))
    ),
)

# --- queries over the index ---------------------------------------------------------------------------------------


def query_terms(spark, sf) -> DataFrame:
    """(qid, place, term): all tokens of each benchmark item."""
    items = read_table(spark, sf, "benchmark").select(F.col("item_id").alias("qid"), tokens(F.col("text")).alias("t"))
    return items.select("qid", F.posexplode("t").alias("place", "term"))


_QUERY = f"q AS (SELECT item_id AS qid, unnest(ts) AS term, unnest(range(0, len(ts))) AS place FROM (SELECT item_id, regexp_extract_all(lower(text), {oracles.TOKEN}) AS ts FROM benchmark))"
_add(
    "query_and",
    lambda spark, sf: query.conjunctive(index.collection(spark, sf, "documents"), query_terms(spark, sf).select("qid", "term").distinct()),
    f"WITH {oracles.postings('documents')}, {_QUERY}, d AS (SELECT DISTINCT qid, term FROM q), n AS (SELECT qid, count(*) AS k FROM d GROUP BY qid) SELECT d.qid, p.docid FROM p JOIN d USING (term) JOIN n USING (qid) GROUP BY d.qid, p.docid, n.k HAVING count(*) = n.k",
)


def _topk(spark, sf):
    n = read_table(spark, sf, "documents").count()
    return query.ranked(index.collection(spark, sf, "documents"), query_terms(spark, sf).select("qid", "term").distinct(), n)


_add(
    "query_or_topk",
    _topk,
    f"WITH {oracles.postings('documents')}, {_QUERY}, d AS (SELECT DISTINCT qid, term FROM q), df AS (SELECT term, count(*) AS df FROM p GROUP BY term), s AS (SELECT qid, docid, round(sum(freq * ln(1 + (SELECT count(*) FROM documents) / df)), 6) AS score FROM p JOIN d USING (term) JOIN df USING (term) GROUP BY qid, docid), r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY score DESC, docid) AS rank FROM s) SELECT qid, docid, score, rank::INT AS rank FROM r WHERE rank <= 10",
)


def _phrases(spark, sf):
    docs = index.assign_docids(read_table(spark, sf, "documents").select("source", "doc_id", "text"), ["source", "doc_id"])
    return query.phrases(docs, tokens(F.col("text")), query_terms(spark, sf))


_add(
    "query_phrase",
    _phrases,
    f"""WITH {_QUERY}, n AS (SELECT qid, count(*) AS k FROM q GROUP BY qid),
d AS (SELECT row_number() OVER (ORDER BY source NULLS FIRST, doc_id NULLS FIRST) AS docid, regexp_extract_all(lower(text), {oracles.TOKEN}) AS ws FROM documents),
e AS (SELECT docid, unnest(ws) AS term, unnest(range(1, len(ws) + 1)) AS pos FROM d),
s AS (SELECT qid, docid, pos - place AS start, count(*) AS hits FROM e JOIN q USING (term) GROUP BY ALL)
SELECT qid, docid, count(*)::BIGINT AS places FROM s JOIN n USING (qid) WHERE hits = k GROUP BY qid, docid""",
)


def _skipping(spark, sf):
    """Blocks that a conjunction has to read of each of its terms, against all of them."""
    postings = index.collection(spark, sf, "documents")
    terms = query_terms(spark, sf).select("qid", "term").distinct()
    found = query.conjunctive(postings, terms).join(terms, "qid").select("term", "docid").distinct()
    summary = index.block_summary(postings.join(terms.select("term").distinct(), "term", "left_semi"))
    read = query.blocks_to_read(summary, found).groupBy("term").agg(F.count("*").alias("read"))
    return summary.groupBy("term").agg(F.count("*").alias("blocks")).join(read, "term", "left").select("term", "blocks", F.coalesce("read", F.lit(0).cast("long")).alias("read"))


_add(
    "query_block_skipping",
    _skipping,
    f"""WITH {oracles.ranked('documents')}, {_QUERY}, d AS (SELECT DISTINCT qid, term FROM q), n AS (SELECT qid, count(*) AS k FROM d GROUP BY qid),
hit AS (SELECT d.qid, p.docid FROM p JOIN d USING (term) JOIN n USING (qid) GROUP BY d.qid, p.docid, n.k HAVING count(*) = n.k),
f AS (SELECT DISTINCT d.term, hit.docid FROM hit JOIN d USING (qid)),
b AS (SELECT term, (pos - 1) // 128 AS blk, min(docid) AS a, max(docid) AS z FROM k SEMI JOIN d USING (term) GROUP BY ALL),
rd AS (SELECT DISTINCT b.term, blk FROM b JOIN f ON b.term = f.term AND f.docid BETWEEN a AND z)
SELECT b.term, count(*)::BIGINT AS blocks, count(rd.blk)::BIGINT AS read FROM b LEFT JOIN rd USING (term, blk) GROUP BY b.term""",
)


def stored_index(spark, sf, name: str = "documents") -> str:
    path = fresh_path(spark, f"index-{name}")
    postings_index.write_index(lists_of(spark, sf, name, 1, 1), path)
    return path


def _fetch(spark, sf):
    terms = [r.term for r in query_terms(spark, sf).select("term").distinct().collect()]  # terms of the stated queries
    return postings_index.fetch_terms(spark, stored_index(spark, sf), terms)


def _stored_and(spark, sf):
    """The conjunctions over the stored index: only the queries' lists are read and decoded."""
    terms = query_terms(spark, sf).select("qid", "term").distinct()
    return query.conjunctive(_fetch(spark, sf), terms)


_add("query_and_stored", _stored_and, _ORACLES["query_and"])
_add("fetch_query_lists", _fetch, f"WITH {oracles.postings('documents')}, {_QUERY} SELECT term, docid, freq FROM p SEMI JOIN q USING (term)")
_add("stored_index_scan", lambda spark, sf: (postings_index.register(spark), spark.read.format("postings_index").load(stored_index(spark, sf, "turns")))[1], f"WITH {oracles.postings('turns')} SELECT term, docid, freq FROM p")


def _udtf(spark, sf):
    table_functions.register(spark, stored_index(spark, sf))
    return spark.sql("SELECT docid, freq FROM decode_postings('the')")


_add("udtf_decode_postings", _udtf, f"WITH {oracles.postings('documents')} SELECT docid, freq FROM p WHERE term = 'the'")


def _udtf_blocks(spark, sf):
    table_functions.register(spark)
    index.to_lists(index.collection(spark, sf, "orders")).createOrReplaceTempView("order_lists")
    return spark.sql("SELECT l.term, b.block, b.first, b.n, b.top FROM order_lists l, LATERAL blocks(l.gaps, 1024) b")


_add(
    "udtf_blocks",
    _udtf_blocks,
    f"WITH {oracles.ranked('orders')} SELECT term, ((pos - 1) // 1024)::BIGINT AS block, min(pos - 1)::BIGINT AS first, count(*)::BIGINT AS n, max(gap)::BIGINT AS top FROM k GROUP BY term, (pos - 1) // 1024",
)


def _flat(spark, sf):
    lists = lists_of(spark, sf, "documents")
    path = fresh_path(spark, "flat")
    return postings_index.write_flat(coding.encode(lists, "gap", coding.train(lists, "gap", "ans_blockpack")), path).agg(F.sum("lists").alias("lists"), F.sum("postings").alias("postings"))


_add("flat_files", _flat, f"WITH {oracles.ranked('documents')} SELECT count(DISTINCT term)::BIGINT AS lists, count(*)::BIGINT AS postings FROM k WHERE kept")

# --- streaming --------------------------------------------------------------------------------------------------


def _stream(spark, sf):
    """Events as ten files in time order with late rows, indexed by micro-batches under models of a sample; all segments together."""
    events = read_table(spark, sf, "events")
    low, high = events.agg(F.min("ts"), F.max("ts")).first()
    micros = lambda c: F.unix_micros(F.to_timestamp(c))
    share = (micros(F.col("ts")) - micros(F.lit(low))) / (micros(F.lit(high)) - micros(F.lit(low)) + 1)
    part = 1 + F.floor(share * 10).cast("int")
    dealt = events.withColumn("part", F.least(F.lit(10), part + F.when(F.col("event_id") % 100 == 0, 2).otherwise(0)))
    root = fresh_path(spark, "events")
    for k in range(1, 11):
        dealt.where(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(f"{root}/in")
    first = segments.segment_lists(segments.event_postings(events))
    codecs = {s: coding.train(first, s, "ans_bytechain", sample=0.5) for s in coding.STREAMS}
    path = fresh_path(spark, "segments")
    segments.index_stream(spark, f"{root}/in", path, codecs).awaitTermination()
    return segments.read_segments(spark, path, codecs).select("term", "docid", "freq")


_add("stream_segments", _stream, "SELECT 'type:' || event_type AS term, event_id + 1 AS docid, 1::BIGINT AS freq FROM events UNION ALL SELECT 'user:' || user_id, event_id + 1, 1 FROM events")
_EPOCH = "epoch_us({})::BIGINT"
_micros = lambda c: F.unix_micros(F.col(c).cast("timestamp")).alias(c)


def _windows(**how):
    return lambda spark, sf: segments.windowed_counts(read_table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp")), **how).select("event_type", _micros("start"), _micros("end"), "n")


_add("op_windows_tumbling", _windows(size="1 hour"), f"SELECT event_type, {_EPOCH.format('b')} AS start, {_EPOCH.format('b')} + 3600000000 AS \"end\", n FROM (SELECT event_type, time_bucket(INTERVAL 1 HOUR, ts, TIMESTAMP '1970-01-01') AS b, count(*)::BIGINT AS n FROM events GROUP BY ALL)")
_add(
    "op_windows_sliding",
    _windows(size="2 hours", slide="1 hour"),
    f"SELECT event_type, {_EPOCH.format('b')} AS start, {_EPOCH.format('b')} + 7200000000 AS \"end\", count(*)::BIGINT AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 1 HOUR, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 1 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 1 HOUR]) AS b FROM events) GROUP BY event_type, b",
)
_add(
    "op_windows_session",
    _windows(gap="30 minutes"),
    f"""WITH e AS (SELECT event_type, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts)),
s AS (SELECT *, sum(new) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT event_type, {_EPOCH.format('min(ts)')} AS start, {_EPOCH.format('max(ts)')} + 1800000000 AS "end", count(*)::BIGINT AS n FROM s GROUP BY event_type, k""",
)



def _streamed(transform, mode: str):
    """The events as a stream, through a transformation, into files.

    Files of the input are ranges of time and are taken in that order, some at once, so that a stage holds the state of a batch
    and of the delay behind it, not of all events; tasks write the rows, and a batch that is tried again replaces its own.
    """

    def run(spark, sf):
        source = fresh_path(spark, "events-in")
        segments.write_by_time(read_table(spark, sf, "events"), source)
        stream = transform(spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", 1).parquet(source))
        return segments.stream_to_files(stream, fresh_path(spark, "streamed"), mode)

    return run


_add("stream_last_docids", lambda spark, sf: _streamed(segments.last_docids, "update")(spark, sf).groupBy("term").agg(F.max("docid").alias("docid"), F.max("df").alias("df")), "WITH t AS (SELECT 'type:' || event_type AS term, event_id + 1 AS docid FROM events UNION ALL SELECT 'user:' || user_id, event_id + 1 FROM events) SELECT term, max(docid)::BIGINT AS docid, count(*)::BIGINT AS df FROM t GROUP BY term")
_add(
    "stream_deduplicated",
    _streamed(lambda s: segments.deduplicated(s.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))).select("event_id", "event_type"), "append"),
    "SELECT event_id, event_type FROM events",
)

# --- relational operators around the methods ------------------------------------------------------------------------


def _asof(spark, sf):
    e = read_table(spark, sf, "events")
    left = e.where("event_id % 2 = 0").select("user_id", "ts", "event_id")
    right = e.where("event_id % 2 = 1").select("user_id", "ts", F.col("value"))
    right = right.groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return segments.last_before(left, right, "user_id", "ts", "value").select("event_id", "last_value")


_add("op_asof", _asof, "WITH r AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_id % 2 = 1 GROUP BY ALL) SELECT l.event_id, r.value AS last_value FROM (SELECT * FROM events WHERE event_id % 2 = 0) l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.ts >= r.ts")
_add(
    "op_semi",
    lambda spark, sf: read_table(spark, sf, "documents").join(read_table(spark, sf, "labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id", "n_chars"),
    "SELECT doc_id, n_chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)",
)
_add(
    "op_anti",
    lambda spark, sf: kept(spark, sf, "turns").select("term").distinct().join(kept(spark, sf, "turns").where("kept").select("term").distinct(), "term", "left_anti"),
    f"WITH {oracles.ranked('turns')} SELECT DISTINCT term FROM k WHERE term NOT IN (SELECT term FROM k WHERE kept)",
)
_add(
    "op_range_join",
    lambda spark, sf: query.blocks_to_read(index.block_summary(index.collection(spark, sf, "lineitem")), index.collection(spark, sf, "lineitem").select("term", "docid")),
    f"WITH {oracles.ranked('lineitem')}, b AS (SELECT term, (pos - 1) // 128 AS block, count(*) AS n, min(docid) AS a, max(docid) AS z FROM k GROUP BY ALL) SELECT DISTINCT b.term, b.block::BIGINT AS block, b.n::BIGINT AS n FROM b JOIN p ON b.term = p.term AND p.docid BETWEEN b.a AND b.z ",
)


def _rolled(spark, sf, how: str):
    rows = stream_rows(spark, sf, "turns").withColumn("short", F.col("mag") <= 2)
    grouped = getattr(rows, how)("stream", "short")
    return grouped.agg(F.count("*").alias("n"), F.sum(bytechain_length(F.col("value")) * 8).cast("long").alias("bits"))


for _how in ("rollup", "cube"):
    _add(f"op_{_how}", lambda spark, sf, h=_how: _rolled(spark, sf, h), f"WITH {oracles.streams('turns')}, x AS (SELECT *, mag <= 2 AS short FROM v) SELECT stream, short, count(*)::BIGINT AS n, (8 * sum({_LENGTH}))::BIGINT AS bits FROM x GROUP BY {_how.upper()} (stream, short)")


def _runs(spark, sf):
    """Runs of ones in the gaps, by gaps and islands."""
    g = index.to_gaps(index.collection(spark, sf, "pages")).where("gap = 1")
    island = F.col("pos") - F.row_number().over(Window.partitionBy("term").orderBy("pos"))
    return g.withColumn("island", island).groupBy("term", "island").agg(F.count("*").alias("run")).groupBy("run").agg(F.count("*").alias("runs"))


_add("op_runs", _runs, f"WITH {oracles.ranked('pages')}, i AS (SELECT term, pos - row_number() OVER (PARTITION BY term ORDER BY pos) AS island FROM k WHERE gap = 1), u AS (SELECT count(*) AS run FROM i GROUP BY term, island) SELECT run::BIGINT AS run, count(*)::BIGINT AS runs FROM u GROUP BY run")


def _setops(spark, sf):
    rows = kept(spark, sf, "turns")
    a, b = rows.where("kept").select("term", "docid"), rows.where("NOT kept").select("term", "docid")
    whole = a.unionByName(b)
    return whole.exceptAll(a).groupBy(F.lit("except").alias("what")).agg(F.count("*").alias("n")).unionByName(whole.intersect(a).groupBy(F.lit("intersect").alias("what")).agg(F.count("*").alias("n"))).unionByName(whole.groupBy(F.lit("union").alias("what")).agg(F.count("*").alias("n")))


_add("op_setops", _setops, f"WITH {oracles.ranked('turns')} SELECT 'except' AS what, count(*)::BIGINT AS n FROM k WHERE NOT kept UNION ALL SELECT 'intersect', count(*) FROM k WHERE kept UNION ALL SELECT 'union', count(*) FROM k")
_add(
    "op_json_props",
    lambda spark, sf: read_table(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n")),
    "SELECT json_extract_string(props, '$.k') AS k, count(*)::BIGINT AS n FROM events GROUP BY 1",
)
_add(
    "op_topk_lists",
    lambda spark, sf: index.collection(spark, sf, "documents").groupBy("term").agg(F.count("*").alias("df"), F.sum("freq").alias("cf")).orderBy(F.desc("df"), "term").limit(50),
    f"WITH {oracles.postings('documents')} SELECT term, count(*)::BIGINT AS df, sum(freq)::BIGINT AS cf FROM p GROUP BY term ORDER BY df DESC, term LIMIT 50",
)
_add(
    "op_interval_join",
    lambda spark, sf: (lambda e: e.alias("a").join(e.alias("b"), F.expr("a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTES")).groupBy(F.col("a.event_type").alias("event_type")).agg(F.count("*").alias("followed")))(read_table(spark, sf, "events")),
    "SELECT a.event_type, count(*)::BIGINT AS followed FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE GROUP BY 1",
)
_add(
    "op_lexicon",
    lambda spark, sf: index.collection(spark, sf, "benchmark").join(index.collection(spark, sf, "documents").groupBy("term").agg(F.count("*").alias("df"), F.sum("freq").alias("cf")), "term").select("term", "docid", "freq", "df", "cf"),
    f"WITH {oracles.postings('benchmark')}, dt AS ({oracles.OCCURRENCES['documents']}), x AS (SELECT term, count(DISTINCT docid) AS df, count(*) AS cf FROM dt GROUP BY term) SELECT term, docid, freq, df::BIGINT AS df, cf::BIGINT AS cf FROM p JOIN x USING (term)",
)


# --- further relational operators ---------------------------------------------------------------------------------

_add(
    "op_percentiles",
    lambda spark, sf: read_table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median"), F.percentile("l_quantity", 0.95).alias("p95"), F.round(F.stddev("l_quantity"), 6).alias("spread")),
    "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, quantile_cont(l_quantity, 0.95) AS p95, round(stddev_samp(l_quantity), 6) AS spread FROM lineitem GROUP BY 1",
)
_add(
    "op_approx_distinct",
    lambda spark, sf: read_table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("about")).select("l_returnflag", "parts", (F.abs(F.col("about") / F.col("parts") - 1) < 0.1).alias("near")),
    "SELECT l_returnflag, count(DISTINCT l_partkey)::BIGINT AS parts, true AS near FROM lineitem GROUP BY 1",
)


def _grouping_sets(spark, sf):
    read_table(spark, sf, "lineitem").createOrReplaceTempView("_lineitem_sets")
    return spark.sql("SELECT l_returnflag, l_linestatus, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS level, count(*) AS n FROM _lineitem_sets GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")


_add(
    "op_grouping_sets",
    _grouping_sets,
    "SELECT l_returnflag, l_linestatus, grouping_id(l_returnflag, l_linestatus)::BIGINT AS level, count(*)::BIGINT AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())",
)


def _ranking(spark, sf):
    """Ranks, quartiles and shares of the lists of a collection by length."""
    df = index.collection(spark, sf, "orders").groupBy("term").agg(F.count("*").alias("df"))
    by = Window.partitionBy(F.lit(1)).orderBy(F.desc("df"), "term")  # a row for each of a few terms
    return df.select("term", "df", F.rank().over(by).alias("rank"), F.ntile(4).over(by).alias("quarter"), F.lag("df").over(by).alias("above"), F.round(F.cume_dist().over(by), 6).alias("share"))


_add(
    "op_window_ranking",
    _ranking,
    f"WITH {oracles.postings('orders')}, d AS (SELECT term, count(*)::BIGINT AS df FROM p GROUP BY term) SELECT term, df, rank() OVER w::INT AS rank, ntile(4) OVER w::INT AS quarter, lag(df) OVER w AS above, round(cume_dist() OVER w, 6) AS share FROM d WINDOW w AS (ORDER BY df DESC, term)",
)
_add(
    "op_merge_join",
    lambda spark, sf: read_table(spark, sf, "orders").hint("merge").join(read_table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")),
    "SELECT c_mktsegment, count(*)::BIGINT AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1",
)
_add(
    "op_dates",
    lambda spark, sf: read_table(spark, sf, "orders").groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q")).agg(F.count("*").alias("n"), F.min(F.date_format("o_orderdate", "yyyy-MM-dd")).alias("first")),
    "SELECT year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, count(*)::BIGINT AS n, min(strftime(o_orderdate, '%Y-%m-%d')) AS first FROM orders GROUP BY ALL",
)
for _name in ("customers", "users", "lineitem_parts", "lineitem_quantity"):
    _add(f"idx_{_name}_postings", lambda spark, sf, n=_name: index.collection(spark, sf, n), f"WITH {oracles.postings(_name)} SELECT term, docid, freq FROM p")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lists of eight postings or more of `documents`, coded by entropy-coded blocks and decoded again."""
    return coding.round_trip(lists_of(spark, sf_dir, "documents", 8, 1), "ans_blockpack")


