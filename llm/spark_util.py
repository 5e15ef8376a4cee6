"""Shared Spark helpers of the operators: staging, bounded grouping, columnar Python passes."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def checkpoint_root(spark: SparkSession) -> str:
    """The shared folder for cut lineage: the session's own, or a temporary one in local mode only."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named:
            if not context.master.startswith("local[") and context.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            named = tempfile.mkdtemp(prefix="spark-stage-")
        context.setCheckpointDir(named)
    return context._jsc.sc().getCheckpointDir().get()


def stage(df: DataFrame) -> DataFrame:
    """Write df as Parquet under the shared checkpoint folder and read it back: lineage ends here, on every executor alike."""
    path = f"{checkpoint_root(df.sparkSession)}/stage-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


#: Bytes of a record batch above which `map_batches` halves it; a single longer row stays whole.
BATCH_BYTES = 8 << 20


def _halves(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    if batch.nbytes <= BATCH_BYTES or batch.num_rows < 2:
        yield batch
    else:
        half = batch.num_rows // 2
        yield from _halves(batch.slice(0, half))
        yield from _halves(batch.slice(half))


def map_batches(df: DataFrame, func: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str) -> DataFrame:
    """mapInArrow with one function of a record batch. Long batches come in slices of at most BATCH_BYTES, so that what func makes of long texts stays small."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in _halves(batch):
                out = func(part)
                if out is not None and out.num_rows:
                    yield out

    return df.mapInArrow(run, schema)


def map_groups(df: DataFrame, keys: list[str], func: Callable[[pa.Table], pa.Table | None], schema: str) -> DataFrame:
    """func on each group of equal keys, streamed from partitions sorted by the keys: memory holds one group, so callers bound groups."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        now: tuple | None = None

        def finish() -> Iterator[pa.RecordBatch]:
            if held:
                out = func(pa.Table.from_batches(held))
                held.clear()
                if out is not None and out.num_rows:
                    yield from out.combine_chunks().to_batches()

        for batch in batches:
            columns = [batch.column(batch.schema.get_field_index(k)).to_pylist() for k in keys]
            begin, rows = 0, list(zip(*columns, strict=True))
            for i, key in enumerate(rows):
                if key != now:
                    if i > begin:
                        held.append(batch.slice(begin, i - begin))
                    yield from finish()
                    begin, now = i, key
            if batch.num_rows > begin:
                held.append(batch.slice(begin))
        yield from finish()

    return df.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(run, schema)


def keyed(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Only the id and the text, under names that nothing else can clash with."""
    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
