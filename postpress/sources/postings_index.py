"""The encoded index on disk, a Python data source over it with term pushdown, a flat file, and table functions.

An index is a Parquet dataset in directories by a hash of the term: one row for each list segment with both coded streams,
rows sorted by term, and one row with the two codecs' models. A reader with a filter on the term opens only the directories of
these terms and, by row group statistics, only the row groups that can hold them.
"""

from __future__ import annotations

import itertools
import json
import struct
import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, In, InputPartition

from ..codecs.base import Codec
from ..codecs.classic import BlockPack, ByteChain, Interpolative
from ..codecs.entropy import AnsBlockPack
from ..codecs.frames import Model
from ..plans.coding import encode_both, train

#: Directories of an index unless it is written with another number, which stands with its models.
BUCKETS = 16
SCHEMA = "term string, docid bigint, freq bigint"


def bucket_of(term: str, buckets: int = BUCKETS) -> int:
    return zlib.crc32(term.encode()) % buckets


def codec_json(codec: Codec) -> str:
    if isinstance(codec, AnsBlockPack):
        return json.dumps({"kind": "ans_blockpack", "size": codec.size, "unit": codec.unit, "model": codec.model.to_json()})
    if isinstance(codec, ByteChain):
        return json.dumps({"kind": "bytechain"})
    if isinstance(codec, BlockPack):
        return json.dumps({"kind": "blockpack", "s": codec.s.tolist(), "size": codec.size, "sel_bits": codec.sel_bits})
    if isinstance(codec, Interpolative):
        return json.dumps({"kind": "interpolative", "bound": codec.bound})
    raise ValueError(f"an index can't be stored under {codec.name}")


def codec_from(text: str) -> Codec:
    d = json.loads(text)
    if d["kind"] == "ans_blockpack":
        return AnsBlockPack(Model.from_json(d["model"]), d["size"], d["unit"])
    return {"bytechain": ByteChain, "blockpack": lambda: BlockPack(d["s"], d["size"], d["sel_bits"]), "interpolative": lambda: Interpolative(d["bound"])}[d["kind"]]()


def write_index(lists: DataFrame, path: str, kind: str = "ans_blockpack", codecs: dict[str, Codec] | None = None, mode: str = "overwrite", buckets: int = BUCKETS, **options) -> dict[str, Codec]:
    """Train (unless codecs are given), encode and write lists. They are read several times: give a written table.

    Lists are dealt by ranges of terms before they are coded, so that the ranges' samples cost no coding.
    """
    codecs = codecs or {s: train(lists, s, kind, **options) for s in ("gap", "freq")}
    bucket = F.pmod(F.crc32(F.col("term").cast("binary")), F.lit(buckets)).cast("int")
    rows = encode_both(lists.withColumn("bucket", bucket).repartitionByRange("bucket", "term"), codecs).withColumn("bucket", bucket)
    rows.sortWithinPartitions("bucket", "term", "seg").write.mode(mode).partitionBy("bucket").parquet(f"{path}/lists")
    spark = lists.sparkSession
    spark.createDataFrame([("buckets", str(buckets)), *((s, codec_json(c)) for s, c in codecs.items())], "stream string, codec string").coalesce(1).write.mode("overwrite").parquet(f"{path}/models")
    return codecs


def _fs(path: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(path if ":/" in path else f"file://{path}")


def _stated(path: str) -> dict[str, str]:
    fs, base = _fs(path)
    return {r["stream"]: r["codec"] for r in pq.read_table(f"{base}/models", filesystem=fs).to_pylist()}


def _codecs(path: str) -> dict[str, Codec]:
    return {s: codec_from(text) for s, text in _stated(path).items() if s != "buckets"}


def read_lists(path: str, files: Sequence[str], terms: set[str] | None, codecs: dict[str, Codec]) -> Iterator[tuple[list[str], np.ndarray, np.ndarray, np.ndarray]]:
    """(terms, n, docids, freqs) of the lists in files, whole lists only."""
    fs, _ = _fs(path)
    for name in files:
        # the opened file, not its path: the directory's name must not become a column
        with fs.open_input_file(name) as f:
            source = pq.ParquetFile(f)
            at = source.schema_arrow.get_field_index("term")
            for g in range(source.num_row_groups):
                stats = source.metadata.row_group(g).column(at).statistics
                if terms is not None and stats is not None and stats.has_min_max and not any(stats.min <= t <= stats.max for t in terms):
                    continue
                rows = source.read_row_group(g, columns=["term", "base", "n", "gap_data", "freq_data"])
                if terms is not None:
                    rows = rows.filter(pc.is_in(rows["term"], pa.array(sorted(terms))))
                if not rows.num_rows:
                    continue
                n = rows["n"].to_numpy().astype(np.int64)
                gaps = codecs["gap"].decode(rows["gap_data"].to_pylist(), n).astype(np.int64)
                offsets = np.concatenate([[0], np.cumsum(n)])
                total = np.concatenate([[0], np.cumsum(gaps)])
                docids = total[1:] - np.repeat(total[offsets[:-1]] - rows["base"].to_numpy(), n)
                yield rows["term"].to_pylist(), n, docids, codecs["freq"].decode(rows["freq_data"].to_pylist(), n).astype(np.int64)


class _Files(InputPartition):
    def __init__(self, files: list[str], terms: list[str] | None):
        self.files, self.terms = files, terms


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.terms = path, None

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("term",):
                got = {f.value}
            elif isinstance(f, In) and f.attribute == ("term",):
                got = set(f.value)
            else:
                yield f
                continue
            self.terms = got if self.terms is None else self.terms & got

    def partitions(self):
        fs, base = _fs(self.path)
        number = int(_stated(self.path)["buckets"])
        buckets = range(number) if self.terms is None else sorted({bucket_of(t, number) for t in self.terms if t is not None})
        out = []
        for b in buckets:
            found = fs.get_file_info(pafs.FileSelector(f"{base}/lists/bucket={b}", allow_not_found=True))
            out += [_Files([x.path], None if self.terms is None else sorted(t for t in self.terms if t is not None)) for x in found if x.path.endswith(".parquet")]
        return out or [_Files([], [])]

    def read(self, partition):
        codecs = _codecs(self.path)
        terms = None if partition.terms is None else set(partition.terms)
        for names, n, docids, freqs in read_lists(self.path, partition.files, terms, codecs):
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.array(names, object), n), pa.string()), pa.array(docids), pa.array(freqs)], ["term", "docid", "freq"])


class PostingsIndexSource(DataSource):
    """spark.read.format("postings_index").load(path)"""

    @classmethod
    def name(cls):
        return "postings_index"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return _Reader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(PostingsIndexSource)


def fetch_terms(spark: SparkSession, path: str, terms: list[str]) -> DataFrame:
    """(term, docid, freq) of a few terms: their lists alone are read and decoded."""
    register(spark)
    return spark.read.format("postings_index").load(path).where(F.col("term").isin(terms))


def write_flat(encoded: DataFrame, path: str) -> DataFrame:
    """One flat file for each task: for each list its length in values and in bytes, and its bytes; behind them the number of lists.

    Lists are written as they come; a task holds one batch. The manifest says what was written.
    """
    from .shared import materialise

    def run(batches):
        from pyspark import TaskContext

        first = next((b for b in batches if b.num_rows), None)
        if first is None:
            return
        fs, base = _fs(path)
        fs.create_dir(base, recursive=True)
        lists = postings = 0
        name = f"part-{TaskContext.get().partitionId():05d}-{TaskContext.get().attemptNumber()}-{TaskContext.get().taskAttemptId()}.lists"
        with fs.open_output_stream(f"{base}/{name}", compression=None) as out:
            for batch in itertools.chain([first], batches):
                for n, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    out.write(struct.pack("<QQ", n, len(data)) + data)
                    lists, postings = lists + 1, postings + n
            out.write(struct.pack("<Q", lists))
        yield pa.RecordBatch.from_pydict({"file": [name], "lists": [lists], "postings": [postings]})

    return materialise(encoded.select("n", "data").mapInArrow(run, "file string, lists long, postings long"), "flat-manifest")


def read_flat(path: str, name: str) -> list[tuple[int, bytes]]:
    fs, base = _fs(path)
    with fs.open_input_file(f"{base}/{name}") as f:
        f.seek(f.size() - 8)
        (lists,) = struct.unpack("<Q", f.read(8))
        f.seek(0)
        out = []
        for _ in range(lists):
            n, size = struct.unpack("<QQ", f.read(16))
            out.append((n, f.read(size)))
        return out
