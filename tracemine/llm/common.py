"""Reading, lineage cuts and Python stages shared by the operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from tracemine.session import cut, ship

#: Rows and bytes of a piece that a stage over whole texts works on at once; a longer row is a piece of its own.
TEXT_ROWS = 512
TEXT_BYTES = 16 << 20

__all__ = ["cut", "discard", "packed", "pieces", "stage", "table", "texts"]

Stage = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def discard(*cuts: DataFrame) -> None:
    """Delete the files of checkpoints that nothing will read again."""
    for df in cuts:
        sc = df.sparkSession.sparkContext
        file = df._jdf.queryExecution().logical().rdd().getCheckpointFile()
        if file.isDefined():
            path = sc._jvm.org.apache.hadoop.fs.Path(file.get())
            path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


def pieces(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.RecordBatch]:
    """The batches in pieces of at most ``rows`` rows and about ``TEXT_BYTES`` bytes."""
    for batch in batches:
        share = max(1, min(rows, batch.num_rows * TEXT_BYTES // max(batch.nbytes, 1)))
        for at in range(0, batch.num_rows, share):
            yield batch.slice(at, share)


def stage(df: DataFrame, run: Stage, schema: str | StructType, rows: int | None = TEXT_ROWS) -> DataFrame:
    """``run`` over the Arrow batches of ``df``, with our code on the workers.

    Batches come as large as the session has them and are cut to bounded pieces on the worker, so
    no setting of the session is changed; ``rows`` None leaves them whole.
    """
    ship(df.sparkSession)
    if rows is None:
        return df.mapInArrow(run, schema)
    return df.mapInArrow(lambda batches: run(pieces(batches, rows)), schema)


def texts(docs: DataFrame, *extra: str) -> DataFrame:
    """doc_id, text (null: empty) and the named columns only."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"), *extra)


def packed(df: DataFrame, rows: int, per_task: int) -> DataFrame:
    """``df`` in as many partitions as its rows need, so that small tables are few tasks."""
    return df.coalesce(1 + rows // per_task)
