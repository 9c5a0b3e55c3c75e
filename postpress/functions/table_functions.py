"""SQL table functions: decoded lists of a stored index, blocks of a list, and the rows of a frame."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udtf, udtf

from ..codecs.frames import Model
from ..sources import postings_index


def register(spark: SparkSession, index_path: str | None = None) -> None:
    """decode_postings(term) over the index at index_path, by Arrow batches; blocks(list, size) and frame_table(model as JSON),
    which stand behind LATERAL, where Spark takes functions by rows alone."""

    @udtf(returnType="block: bigint, first: bigint, n: bigint, top: bigint")
    class Blocks:
        def eval(self, values: list, size: int):
            flat = np.asarray(values or [], np.int64)
            first = np.arange(0, len(flat), size)
            if len(first):
                yield from zip((first // size).tolist(), first.tolist(), np.minimum(size, len(flat) - first).tolist(), np.maximum.reduceat(flat, first).tolist(), strict=True)

    @udtf(returnType="ctx: int, band: int, low: bigint, size: bigint, slots: bigint, first_slot: bigint, m_bits: int")
    class FrameTable:
        def eval(self, model: str):
            yield from Model.from_json(model).rows()

    spark.udtf.register("blocks", Blocks)
    spark.udtf.register("frame_table", FrameTable)
    if index_path is None:
        return

    @arrow_udtf(returnType="docid: bigint, freq: bigint")
    class DecodePostings:
        def eval(self, term: pa.Array) -> Iterator[pa.Table]:
            wanted = term[0].as_py()
            reader = postings_index._Reader(index_path)
            reader.terms = {wanted}
            codecs = postings_index._codecs(index_path)
            for p in reader.partitions():
                for _, _, docids, freqs in postings_index.read_lists(index_path, p.files, {wanted}, codecs):
                    yield pa.table({"docid": docids, "freq": freqs})

    spark.udtf.register("decode_postings", DecodePostings)
