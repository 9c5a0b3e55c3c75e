"""encode_list and decode_list: Arrow functions over columns of lists, also by SQL name."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.functions import arrow_udf

from ..codecs.base import Codec


def list_functions(codec: Codec):
    """(encode_list(array) -> binary, decode_list(binary, n) -> array) under a codec; null lists stay null."""

    @arrow_udf("binary")
    def encode_list(values: pa.Array) -> pa.Array:
        n = values.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        data = codec.encode(values.flatten().to_numpy(zero_copy_only=False).astype(np.uint64), np.concatenate([[0], np.cumsum(n)])).data
        return pa.array([d if ok else None for d, ok in zip(data, values.is_valid().to_pylist(), strict=True)], pa.binary())

    @arrow_udf("array<bigint>")
    def decode_list(data: pa.Array, n: pa.Array) -> pa.Array:
        sizes = n.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        ok = data.is_valid().to_pylist()
        flat = codec.decode([d for d in data.to_pylist() if d is not None], sizes[np.array(ok, bool)]).astype(np.int64)
        at = np.concatenate([[0], np.cumsum(np.where(ok, sizes, 0))]).tolist()
        return pa.array([flat[a:b].tolist() if good else None for a, b, good in zip(at, at[1:], ok, strict=False)], pa.list_(pa.int64()))

    return encode_list, decode_list


def register(spark: SparkSession, codec: Codec) -> None:
    encode_list, decode_list = list_functions(codec)
    spark.udf.register("encode_list", encode_list)
    spark.udf.register("decode_list", decode_list)
