"""Plumbing that the corpus operators share: table access and bounded Arrow batches."""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: One Python call sees at most so many rows and so many bytes of text (one longer text goes alone).
BATCH_ROWS = 2048
BATCH_BYTES = 4 << 20

#: Columns of the `documents` table; pipeline stages give these back.
DOCUMENT_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bounded(batch: pa.RecordBatch, text: str) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose texts stay below BATCH_BYTES together."""
    sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_pylist()
    start = held = 0
    for i, n in enumerate(sizes):
        if i > start and (held + n > BATCH_BYTES or i - start >= BATCH_ROWS):
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n
    if start < len(sizes):
        yield batch.slice(start)


def tidied(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """The function of a task's batches, after which its worker gives free memory back: workers live on, and what they
    hold counts against their executor."""

    def tidy(batches: Iterator) -> Iterator:
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # not this C library
            pass

    return tidy


def map_texts(df: DataFrame, columns: list[str], schema: str, make: Callable[[], Callable[[pa.RecordBatch], dict]], text: str = "text", done: Callable[[], None] | None = None) -> DataFrame:
    """Narrow map over the given columns only. `make()` runs once a task and returns the function of a bounded batch,
    which gives a dict of output columns in the order of `schema`. `done()` runs when a task ends."""
    out_schema = df.sparkSession.createDataFrame([], schema).schema if isinstance(schema, str) else schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        target = to_arrow_schema(out_schema)
        work = make()
        for whole in batches:
            for part in bounded(whole, text):
                got = work(part)
                yield pa.RecordBatch.from_arrays([_array(got[f.name], f.type) for f in target], schema=target)
        if done is not None:
            done()

    return df.select(*columns).mapInArrow(tidied(run), out_schema)


def _array(values, kind: pa.DataType) -> pa.Array:
    if isinstance(values, pa.ChunkedArray):
        values = values.combine_chunks()
    if isinstance(values, pa.Array):
        return values if values.type == kind else values.cast(kind)
    return pa.array(values, type=kind)


def shared_base(spark: SparkSession) -> str:
    """The folder that the cluster's machines share. Where none is set, a local session (tests) gets one of its own and
    a cluster an error: a folder of one machine would be lost with it, and the others could not read it."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if named is None:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        import tempfile

        named = tempfile.mkdtemp(prefix="shared-")
        sc.setCheckpointDir(named)
    return named


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder below the one that the cluster shares."""
    return f"{shared_base(spark)}/{name}-{uuid.uuid4().hex}"


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage through the folder that all executors share."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(shared_base(df.sparkSession))
    return df.checkpoint(eager=True)


def written(df: DataFrame, name: str) -> DataFrame:
    """The frame as a new table in the shared folder: columns that a reader leaves out are not read."""
    folder = shared_folder(df.sparkSession, name)
    df.write.parquet(folder)
    return df.sparkSession.read.schema(df.schema).parquet(folder)


def text_or_empty(column: str = "text"):
    return F.coalesce(F.col(column), F.lit(""))


def map_groups(df: DataFrame, key: str, schema: str, work: Callable[[pa.RecordBatch], list[tuple]], least: int = 2) -> DataFrame:
    """`work` sees the rows of each key of `least` rows or more together, and gives tuples of `schema`.

    Rows are dealt out by the key and sorted, so that groups pass as runs of Arrow batches: one Python call a batch
    instead of one data frame a group. The caller bounds the rows of a key."""
    out_schema = df.sparkSession.createDataFrame([], schema).schema
    columns = [key, *(c for c in df.columns if c != key)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        from pyspark.sql.pandas.types import to_arrow_schema

        target = to_arrow_schema(out_schema)
        held: list[pa.RecordBatch] = []

        def closed(parts: list[pa.RecordBatch]) -> list[tuple]:
            rows = sum(p.num_rows for p in parts)
            return work(parts[0] if len(parts) == 1 else pa.Table.from_batches(parts).combine_chunks().to_batches()[0]) if rows >= least else []

        def packed(got: list[tuple]) -> pa.RecordBatch:
            cells = list(zip(*got, strict=True)) if got else [[]] * len(target)
            return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(cells, target, strict=True)], schema=target)

        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]
            got: list[tuple] = []
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if held and keys[a] != last:
                    got += closed(held)
                    held = []
                if b < len(keys):
                    if held:
                        got += closed([*held, batch.slice(a, b - a)])
                        held = []
                    elif b - a >= least:
                        got += work(batch.slice(a, b - a))
                else:
                    held.append(batch.slice(a, b - a))
                    last = keys[a]
            yield packed(got)
        if held:
            yield packed(closed(held))

    return df.select(*columns).repartition(key).sortWithinPartitions(key).mapInArrow(tidied(run), out_schema)


#: Keys with a greater share of the rows than one in so many are hot: there can't be more of them than that.
HOT_KEYS = 4096


def join_hot(rows: DataFrame, right: DataFrame, keys: list[str], weight, total: int) -> DataFrame:
    """Inner join of `rows` with one `right` row a key, whose `weight` is the key's number of rows of `total`.

    The right rows of hot keys, HOT_KEYS at most, are broadcast, so that no task gets all rows of a hot key."""
    hot = weight * HOT_KEYS > total
    some = F.broadcast(right.where(hot))
    apart = rows.join(some.select(*keys), keys, "left_anti")
    return rows.join(some, keys).unionByName(apart.join(right.where(~hot), keys))


#: A filter of so many bits is broadcast whatever the number of its members; it only spares work and never decides.
FILTER_BITS = 1 << 25


class MemberFilter:
    """Fixed-size filter of 64-bit names, made on the executors: false for names that are surely no member."""

    def __init__(self, words):
        self.words = words

    @staticmethod
    def places(names):
        from .hashing import mix

        return [(mix(names, 40 + k) % FILTER_BITS).astype("int64") for k in range(3)]

    @classmethod
    def of(cls, names: DataFrame) -> MemberFilter:
        """Of the only column of a frame."""
        import numpy as np

        spots = np.zeros(FILTER_BITS // 64, dtype=np.uint64)

        def places(batches):
            for batch in batches:
                at = np.concatenate(cls.places(batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)))
                word, bit = at >> 6, np.uint64(1) << (at & 63).astype(np.uint64)
                unique, inverse = np.unique(word, return_inverse=True)
                bits = np.zeros(len(unique), dtype=np.uint64)
                np.bitwise_or.at(bits, inverse, bit)
                yield pa.RecordBatch.from_arrays([pa.array(unique), pa.array(bits.view(np.int64))], names=["word", "bits"])

        rows = names.mapInArrow(tidied(places), "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).toArrow()
        spots[rows.column("word").to_numpy()] = rows.column("bits").to_numpy().view(np.uint64)
        return cls(spots)

    def may_hold(self, names):
        import numpy as np

        found = np.ones(len(names), dtype=bool)
        for at in self.places(names):
            found &= (self.words[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1) > 0
        return found
