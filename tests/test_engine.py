import os

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from postpress.functions import columns
from postpress.operators import index
from postpress.plans import catalog, coding
from postpress.sources import postings_index, tables
from postpress.sources.shared import fresh_path
from postpress.streaming import segments

SF = "/root/testdata/sf0.01"

#: A cross-section of the registered queries; the driver compares all of them.
COMPARED = [
    "idx_documents_postings",
    "idx_pages_gaps",
    "idx_positions",
    "gaps_inverse",
    "filter_report_documents",
    "ones_share",
    "entropy0",
    "bytechain_bytes_hist",
    "secondary_cost_bytechain",
    "secondary_cost_interpolative",
    "blockpack_bpp_sweep",
    "selector_entropy",
    "wordpack9_words",
    "wordpack16_words",
    "rt_ans_blockpack_documents",
    "rt_ans_wordpack_lineitem",
    "rt_interpolative_documents",
    "ans_worked_states",
    "normalise_worked",
    "block_context_counts_kernel",
    "est_context_counts",
    "query_phrase",
    "fetch_query_lists",
    "stream_segments",
    "op_asof",
    "op_range_join",
    "idx_vectors_postings",
    "query_and",
    "query_and_stored",
    "query_or_topk",
    "query_block_skipping",
    "udtf_decode_postings",
    "udtf_blocks",
    "ans_worked_bits",
    "secondary_cost_interpolative_documents",
    "raw_bits",
    "stream_last_docids",
    "op_percentiles",
    "op_approx_distinct",
    "op_grouping_sets",
    "op_window_ranking",
    "op_merge_join",
    "op_dates",
    "idx_customers_postings",
    "idx_users_postings",
    "idx_lineitem_parts_postings",
    "idx_lineitem_quantity_postings",
]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in tables.SCHEMAS:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def rows(df):
    plain = lambda v: None if v is None or v is pd.NA or v != v else float(v) if isinstance(v, float) else v if isinstance(v, (str, bool)) else int(v) if hasattr(v, "__int__") else str(v)
    return sorted((tuple(plain(v) for v in r) for r in df[sorted(df.columns)].astype(object).values.tolist()), key=repr)


@pytest.mark.parametrize("name", COMPARED)
def test_query_equals_sql(spark, duck, name):
    got = catalog.queries()[name](spark, SF).toPandas()
    want = duck.sql(catalog.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


def test_oracles_have_queries():
    assert set(catalog.oracle_sql()) <= set(catalog.queries())


def test_docids_equal_row_numbers(spark):
    docs = spark.range(1000).select(((F.col("id") * 7919) % 1000).alias("k"))
    for n in (1, 3, 16):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        assert {(r.k, r.docid) for r in index.assign_docids(docs, ["k"]).collect()} == {(k, k + 1) for k in range(1000)}
    spark.conf.set("spark.sql.shuffle.partitions", 4)
    assert index.assign_docids(docs.where("false"), ["k"]).collect() == []


def test_docids_need_no_single_partition(spark):
    plan = index.collection(spark, SF, "documents")._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan


@pytest.mark.parametrize("width", [7, 100, 1 << 20])
def test_positions_and_gaps_cross_segments(spark, width):
    rows = [("a", d) for d in (1, 2, 7, 8, 50, 51, 300)] + [("b", d) for d in (9, 1000)] + [("c", 5)]
    p = spark.createDataFrame([(t, d, 1) for t, d in rows], "term string, docid bigint, freq bigint")
    got = sorted((r.term, r.pos, r.gap, r.df) for r in index.positioned(p, width).collect())
    want, last = [], {}
    for t, d in rows:
        pos, prev = last.get(t, (0, 0))
        want.append((t, pos + 1, d - prev, sum(x == t for x, _ in rows)))
        last[t] = (pos + 1, d)
    assert got == sorted(want)


@pytest.mark.parametrize("width", [None, 50, 1000])
def test_segments_hold_the_same_postings(spark, width):
    p = index.collection(spark, SF, "turns")
    lists = index.to_lists(p, width)
    key = lambda df: {(r.term, r.docid, r.freq) for r in df.collect()}
    assert key(index.from_lists(lists)) == key(p)
    if width:
        assert lists.agg(F.max("n")).first()[0] <= width
    cut = index.to_lists(p, width, 32, 8)
    want = index.filter_lists(p, 32, 8).where("kept")
    assert key(index.from_lists(cut)) == key(want)


def test_models_are_equal_however_lists_are_dealt(spark):
    lists = index.to_lists(index.collection(spark, SF, "turns"), None, 16, 1)
    models = {coding.train(lists.repartition(n), "gap", "ans_blockpack").model.to_json() for n in (1, 4, 16)}
    assert len(models) == 1


def test_sampled_training_stays_codable(spark):
    lists = index.to_lists(index.collection(spark, SF, "turns"), None, 16, 1)
    for kind in ("ans_blockpack", "ans_bytechain"):
        codec = coding.train(lists, "gap", kind, sample=0.05)
        back = coding.decode(coding.encode(lists, "gap", codec), codec)
        assert back.join(lists.select("term", "seg", "gaps"), ["term", "seg"]).where("values != gaps").count() == 0


def test_coding_has_no_exchange(spark):
    lists = spark.read.schema("term string, seg int, base long, n long, gaps array<long>, freqs array<long>").parquet(_lists(spark))
    plan = coding.encode(lists, "gap", coding.train(lists, "gap", "bytechain"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "freqs" not in plan.split("ReadSchema")[1].split("\n")[0]


def _lists(spark):
    path = fresh_path(spark, "lists")
    index.to_lists(index.collection(spark, SF, "turns"), None, 16, 1).write.parquet(path)
    return path


def test_data_source_reads_only_asked_terms(spark):
    path = fresh_path(spark, "index")
    p = index.collection(spark, SF, "turns")
    postings_index.write_index(index.to_lists(p), path)
    got = postings_index.fetch_terms(spark, path, ["the", "of", "nosuchterm"])
    want = {(r.term, r.docid, r.freq) for r in p.where("term IN ('the', 'of')").collect()}
    assert {(r.term, r.docid, r.freq) for r in got.collect()} == want
    reader = postings_index._Reader(path)
    assert list(reader.pushFilters([postings_index.In(("term",), ("the", "of"))])) == []
    assert len(reader.partitions()) < postings_index.BUCKETS


def test_index_under_other_codecs(spark):
    p = index.collection(spark, SF, "benchmark")
    for kind in ("bytechain", "blockpack", "interpolative"):
        path = fresh_path(spark, "index")
        postings_index.write_index(index.to_lists(p), path, kind)
        postings_index.register(spark)
        assert spark.read.format("postings_index").load(path).exceptAll(p.select("term", "docid", "freq")).count() == 0


def test_flat_files(spark):
    lists = index.to_lists(index.collection(spark, SF, "benchmark"))
    codec = coding.train(lists, "gap", "bytechain")
    path = fresh_path(spark, "flat")
    manifest = postings_index.write_flat(coding.encode(lists, "gap", codec), path).collect()
    found = [x for m in manifest for x in postings_index.read_flat(path, m.file)]
    assert len(found) == lists.count() and sum(n for n, _ in found) == lists.agg(F.sum("n")).first()[0]
    n, data = found[0]
    assert len(codec.decode([data], __import__("numpy").array([n]))) == n


def test_stream_puts_late_rows_aside(spark):
    events = tables.read_table(spark, SF, "events").orderBy("ts").limit(600)
    root = fresh_path(spark, "in")
    late = events.where("event_id % 50 = 0")
    os.makedirs(root.removeprefix("file:"), exist_ok=True)
    events.where("event_id % 50 <> 0").coalesce(1).write.mode("append").parquet(f"{root}/e")
    import time

    time.sleep(1.1)  # files are taken by their time
    late.coalesce(1).write.mode("append").parquet(f"{root}/e")
    codecs = {s: coding.train(segments.segment_lists(segments.event_postings(events)), s, "bytechain") for s in coding.STREAMS}
    path = fresh_path(spark, "seg")
    segments.index_stream(spark, f"{root}/e", path, codecs).awaitTermination()
    got = segments.read_segments(spark, path, codecs)
    assert got.where("side").count() > 0
    assert {(r.term, r.docid) for r in got.collect()} == {(r.term, r.docid) for r in segments.event_postings(events).collect()}
    merged = segments.merge_segments(spark, path, codecs)
    assert merged.agg(F.sum("n")).first()[0] == segments.event_postings(events).count()


def test_column_functions(spark):
    columns.register(spark)
    v = [1, 2, 3, 4, 5, 128, 129, 16384, 16385, 2**25, 2**25 + 1]
    df = spark.createDataFrame([(x,) for x in v], "v bigint")
    got = df.select("v", columns.magnitude(F.col("v")).alias("m"), columns.bytechain_length(F.col("v")).alias("b"), F.expr("magnitude(v) AS sm"), F.expr("bytechain_size(v) AS sb")).collect()
    assert [r.m for r in got] == [0, 1, 2, 2, 3, 7, 8, 14, 15, 25, 26] == [r.sm for r in got]
    assert [r.b for r in got] == [1, 1, 1, 1, 1, 1, 2, 2, 3, 4, 4] == [r.sb for r in got]


def test_other_formats(spark, tmp_path):
    (tmp_path / "a.json").write_text('{"key": "k1", "text": "one two"}\n')
    (tmp_path / "b.csv").write_text('key,text\nk2,"three, four"\n')
    (tmp_path / "c.txt").write_text("five six\n")
    got = [tuple(tables.read_documents(spark, f"file://{tmp_path}/{f}", k).first()) for f, k in (("a.json", "json"), ("b.csv", "csv"), ("c.txt", "text"))]
    assert got == [("k1", "one two"), ("k2", "three, four"), (None, "five six")]


def test_entry(spark):
    import __spark_entry__

    df = __spark_entry__.entry(spark)
    assert df.columns == ["term", "docid", "freq"] and df.count() > 0


def test_list_functions(spark):
    from postpress.codecs.classic import BlockPack
    from postpress.functions import udfs

    udfs.register(spark, BlockPack())
    spark.createDataFrame([([1, 2, 300],), ([],), (None,), ([7],)], "v array<bigint>").createOrReplaceTempView("some_lists")
    rows = spark.sql("SELECT v, decode_list(encode_list(v), size(v)) AS w FROM some_lists").collect()
    assert all(r.v == r.w for r in rows)


def test_vectors_have_all_components(spark):
    sizes = [len(r.embedding) for r in spark.read.parquet(f"{SF}/embeddings.parquet").select("embedding").collect()]
    got = catalog.queries()["idx_vectors_postings"](spark, SF)
    assert got.count() == sum(sizes)
    assert {int(r.term) for r in got.select("term").distinct().collect()} == set(range(max(sizes)))


def test_range_join_takes_all_postings(spark):
    want = index.block_summary(index.collection(spark, SF, "lineitem")).select("term", "block", "n")
    got = catalog.queries()["op_range_join"](spark, SF).select("term", "block", "n")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_gaps_inverse_crosses_segments(spark):
    p = index.collection(spark, SF, "turns").where("length(term) < 4")
    key = lambda df: {(r.term, r.docid, r.freq) for r in df.collect()}
    assert key(index.from_gaps(index.to_gaps(p), 5)) == key(p)


def test_blocks_to_read_equals_the_product(spark):
    r = __import__("random").Random(3)
    p = spark.createDataFrame([(t, d, 1) for t in "abc" for d in sorted(r.sample(range(1, 5000), 700 if t != "c" else 3))], "term string, docid bigint, freq bigint")
    summary = index.block_summary(p, 16)
    asked = spark.createDataFrame([(t, r.randint(1, 5200)) for t in "abcd" for _ in range(60)], "term string, docid bigint")
    from postpress.operators import query

    want = summary.join(asked, "term").where("docid BETWEEN min_docid AND max_docid").select("term", "block", "n").distinct()
    assert set(map(tuple, query.blocks_to_read(summary, asked).collect())) == set(map(tuple, want.collect()))


def test_index_with_other_buckets(spark):
    path = fresh_path(spark, "index")
    p = index.collection(spark, SF, "benchmark")
    postings_index.write_index(index.to_lists(p), path, "bytechain", buckets=3)
    terms = [r.term for r in p.select("term").distinct().limit(5).collect()]
    got = postings_index.fetch_terms(spark, path, terms)
    assert {(r.term, r.docid) for r in got.collect()} == {(r.term, r.docid) for r in p.where(F.col("term").isin(terms)).collect()}


def test_frame_table(spark):
    from postpress.codecs.frames import Model
    from postpress.functions import table_functions

    table_functions.register(spark)
    model = Model.fit({(0, 0): 5, (1, 0): 3, (1, 1): 4}, (0, 1))
    spark.createDataFrame([(model.to_json(),)], "m string").createOrReplaceTempView("some_model")
    got = spark.sql("SELECT f.* FROM some_model, LATERAL frame_table(m) f").collect()
    assert [tuple(r) for r in got] == model.rows()


def test_round_trip_moves_nothing(spark):
    lists = spark.read.schema("term string, seg int, base long, n long, gaps array<long>, freqs array<long>").parquet(_lists(spark))
    plan = coding.round_trip(lists, "blockpack")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Window" not in plan


def test_phrases_move_starts_of_rare_terms_alone(spark):
    from postpress.operators import query

    r = __import__("random").Random(5)
    texts = [[r.choice("abc") for _ in range(r.randint(0, 40))] for _ in range(300)]
    for k in range(0, 300, 60):
        texts[k] += ["rare", "a", "b"]
    asked = {1: ["a", "b"], 2: ["a", "rare", "a", "b"], 3: ["b", "nowhere"], 4: ["c"], 5: ["a", "a", "a"], 6: ["rare", "a", "b", "c"]}
    docs = spark.createDataFrame(list(enumerate(texts)), "docid bigint, ws array<string>")
    queries = spark.createDataFrame([(q, k, t) for q, ts in asked.items() for k, t in enumerate(ts)], "qid bigint, place int, term string")
    want = {(q, d, n) for q, ts in asked.items() for d, ws in enumerate(texts) if (n := sum(ws[i : i + len(ts)] == ts for i in range(len(ws))))}
    assert {tuple(x) for x in query.phrases(docs, F.col("ws"), queries).collect()} == want
    starts = query.anchored(docs, F.col("ws"), queries).collect()
    assert sum(len(x.starts) for x in starts if x.qid in (2, 6)) <= 10 and not any(x.qid == 3 for x in starts)


def test_streams_go_to_files_in_order_of_time(spark, monkeypatch):
    monkeypatch.setattr(segments, "write_by_time", lambda events, path, write=segments.write_by_time: write(events, path, 1500))
    events = tables.read_table(spark, SF, "events")
    path = fresh_path(spark, "by-time")
    assert segments.write_by_time(events, path) == 7
    ranges = spark.read.parquet(path).groupBy(F.input_file_name().alias("f")).agg(F.min("ts").alias("a"), F.max("ts").alias("z"), F.count("*").alias("n")).orderBy("a").collect()
    assert len(ranges) == 7 and all(x.z < y.a for x, y in zip(ranges, ranges[1:])) and max(x.n for x in ranges) < 1700
    assert [x.f for x in ranges] == sorted((x.f for x in ranges), key=lambda f: os.stat(f.removeprefix("file://")).st_mtime_ns)
    got = catalog.queries()["stream_deduplicated"](spark, SF)
    assert "LocalTableScan" not in got._jdf.queryExecution().executedPlan().toString()  # a table in the driver's memory
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, events.select("event_id", "event_type").collect()))
    last = catalog.queries()["stream_last_docids"](spark, SF)
    assert {tuple(x) for x in last.collect()} == {tuple(x) for x in segments.last_docids(events).select(*last.columns).collect()}


@pytest.mark.parametrize("name", ["ans_worked_states", "ans_worked_bits", "normalise_worked"])
def test_worked_frames_follow_the_table(spark, tmp_path, name):
    tables.read_table(spark, SF, "lineitem").where("l_orderkey % 3 = 0").write.parquet(f"{tmp_path}/lineitem.parquet")
    got = catalog.queries()[name](spark, str(tmp_path)).toPandas()
    con = duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet/*.parquet'")
    want = con.sql(catalog.oracle_sql()[name]).df()
    assert rows(got) == rows(want)
    assert len(got) != len(catalog.queries()[name](spark, SF).toPandas()) or name == "normalise_worked"
    if name == "normalise_worked":
        assert got.n.sum() == tables.read_table(spark, str(tmp_path), "lineitem").count()
