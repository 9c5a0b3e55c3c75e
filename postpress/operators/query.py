"""Queries over postings: conjunctions, ranked disjunctions, phrases, and skipping by block summaries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.shared import materialise

#: Query terms up to which they are broadcast.
SMALL_QUERY = 100_000


def _terms(postings: DataFrame, queries: DataFrame) -> DataFrame:
    """postings of the terms of (qid, term) rows; a small set of queries is broadcast after its size was counted."""
    small = queries.limit(SMALL_QUERY + 1).count() <= SMALL_QUERY
    return postings.join(F.broadcast(queries) if small else queries, "term")


def conjunctive(postings: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, docid) of documents that hold all terms of a query."""
    wanted = queries.groupBy("qid").agg(F.count("*").alias("k"))
    met = _terms(postings, queries).groupBy("qid", "docid").agg(F.count("*").alias("hits"))
    return met.join(wanted, "qid").where("hits = k").select("qid", "docid")


def ranked(postings: DataFrame, queries: DataFrame, documents: int, k: int = 10) -> DataFrame:
    """(qid, docid, score, rank): the k best sums of freq * ln(1 + N / df); ties to the smaller document.

    Only postings of the queries' terms are kept, written once: lengths and scores are two readings of them.
    """
    asked = materialise(_terms(postings, queries.select("term").distinct()).select("term", "docid", "freq"), "asked-postings")
    df = asked.groupBy("term").agg(F.count("*").alias("df"))
    weighed = _terms(asked, queries.join(df, "term")).withColumn("w", F.col("freq") * F.log(1 + F.lit(documents) / F.col("df")))
    scores = weighed.groupBy("qid", "docid").agg(F.round(F.sum("w"), 6).alias("score"))
    order = Window.partitionBy("qid").orderBy(F.desc("score"), F.asc("docid"))
    return scores.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def anchored(docs: DataFrame, terms: Column, queries: DataFrame) -> DataFrame:
    """(qid, docid, starts): where each query would have to begin, by the positions of its rarest term alone.

    All occurrences are counted, but only by term; positional lists are made of one term for each query. A query with a term that no
    document holds has no rows.
    """
    each = docs.select("docid", F.explode(terms).alias("term"))
    held = _terms(each, queries.select("term").distinct()).groupBy("term").agg(F.count("*").alias("cf"))
    ways = queries.join(held, "term", "left").groupBy("qid").agg(F.min(F.struct("cf", "place", "term")).alias("a"))
    anchors = materialise(ways.where("a.cf IS NOT NULL").select("qid", "a.term", "a.place"), "anchors")
    placed = docs.select("docid", F.posexplode(terms).alias("pos", "term"))
    asked = _terms(placed, anchors.select("term").distinct())
    lists = asked.groupBy("term", "docid").agg(F.sort_array(F.collect_list((F.col("pos") + 1).cast("int"))).alias("positions"))
    starts = F.filter(F.transform("positions", lambda p: p - F.col("place")), lambda s: s >= 1)
    return _terms(lists, anchors).select("qid", "docid", starts.alias("starts")).where("size(starts) > 0")


def phrases(docs: DataFrame, terms: Column, queries: DataFrame) -> DataFrame:
    """(qid, docid, places): places of (docid, ...) rows where the terms of (qid, place, term) rows stand one behind the other.

    What is moved is the starts by the rarest terms, and texts only if the documents with a start are many: never the
    occurrences of common terms for each query that holds them.
    """
    met = materialise(anchored(docs, terms, queries), "starts")
    words = queries.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("place", "term"))).alias("w")).select("qid", F.col("w.term").alias("words"))
    both = docs.join(met, "docid").join(words, "qid")
    # a text's terms are a lambda's argument, so that they are made once for all of its starts
    found = F.transform(F.array(terms), lambda ts: F.size(F.filter("starts", lambda s: F.slice(ts, s, F.size("words")) == F.col("words"))))
    return both.select("qid", "docid", found[0].cast("long").alias("places")).where("places > 0")


def blocks_to_read(summary: DataFrame, candidates: DataFrame) -> DataFrame:
    """(term, block, n) of the blocks whose range of documents holds a candidate (term, docid): the others are skipped.

    A term's documents are cut into cells as wide as its blocks are on average. A block lies in the cells that it reaches into
    (under two for each block, all together), a candidate in one: both sides meet by term and cell, never a whole list with itself.
    """
    spans = summary.groupBy("term").agg(F.min("min_docid").alias("_low"), F.max("max_docid").alias("_high"), F.count("*").alias("_blocks"))
    spans = spans.select("term", "_low", "_high", F.ceil((F.col("_high") - F.col("_low") + 1) / F.col("_blocks")).alias("_width"))
    cell = lambda docid: F.floor((F.col(docid) - F.col("_low")) / F.col("_width"))
    blocks = summary.join(spans, "term").select("term", "block", "n", "min_docid", "max_docid", F.explode(F.sequence(cell("min_docid"), cell("max_docid"))).alias("_cell"))
    asked = candidates.join(spans, "term").where("docid BETWEEN _low AND _high").select("term", "docid", cell("docid").alias("_cell"))
    return asked.join(blocks, ["term", "_cell"]).where("docid BETWEEN min_docid AND max_docid").select("term", "block", "n").distinct()
