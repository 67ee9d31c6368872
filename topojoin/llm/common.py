"""Helpers shared by the training-data operators."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Callable, Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window, functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

#: Rows handed to a Python function at once: bounds the memory of a worker on long texts.
CHUNK_ROWS = 256
LOCAL_CHECKPOINTS = "/tmp/checkpoints/topojoin"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: No success marker: on file systems without native support each one makes the driver start a process.
NO_MARKER = {"mapreduce.fileoutputcommitter.marksuccessfuljobs": "false"}


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Our own only where the session names none and all runs on this machine."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return (named or LOCAL_CHECKPOINTS).rstrip("/")


#: Folders written and not yet deleted, in order.
_written: list[tuple[SparkSession, str]] = []


def new_folder(spark: SparkSession, label: str) -> str:
    path = f"{shared_dir(spark)}/topojoin-{label}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Cut the lineage: write to the shared folder and read back. Survives lost executors."""
    spark = df.sparkSession
    path = new_folder(spark, label)
    df.write.options(**NO_MARKER).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def mark() -> int:
    """For ``release``: everything written from here on."""
    return len(_written)


def release(since: int = 0, keep: int = 0) -> None:
    """Delete the intermediate folders written since a mark, but for the last ``keep``. Nothing may read them any more."""
    gone = _written[since : len(_written) - keep]
    del _written[since : len(_written) - keep]
    for spark, path in gone:
        jvm = spark.sparkContext._jvm
        if jvm is None:
            continue
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)


@atexit.register
def _release_at_exit() -> None:
    try:
        release()
    except Exception:  # the session is gone: its folders stay for whoever cleans the checkpoint folder
        pass


def named_rows(docs: DataFrame) -> tuple[DataFrame, bool]:
    """``docs`` with ``_row``, a number that orders documents by doc_id and tells different texts of one doc_id apart.

    It is the doc_id itself where no id is repeated (the second result says whether one is).
    Otherwise the pairs of id and digest of the text are numbered in order, over the whole
    table; rows equal in both share a number. Null for a null id.
    """
    doc_id, digest = F.col("doc_id").cast("long"), F.sha2(F.coalesce("text", F.lit("")), 256)
    again = docs.select(doc_id.alias("_i")).where("_i IS NOT NULL").groupBy("_i").count().where("count > 1").select("_i")
    if again.isEmpty():
        return docs.withColumn("_row", doc_id), False
    again = materialise(again, "again")
    texts = docs.join(again, doc_id == F.col("_i"), "left_semi").select(doc_id.alias("_i"), digest.alias("_d")).distinct()
    alone = docs.select(doc_id.alias("_i")).where("_i IS NOT NULL").join(again, "_i", "left_anti").withColumn("_d", F.lit(None).cast("string"))
    ranged = materialise(texts.unionByName(alone).repartitionByRange("_i", "_d").withColumn("_p", F.spark_partition_id()), "ranged")
    held = {r["_p"]: r["count"] for r in ranged.groupBy("_p").count().collect()}  # one row for each partition
    starts, total = [], 0
    for part in sorted(held):
        starts.append((part, total))
        total += held[part]
    offsets = docs.sparkSession.createDataFrame(starts, "_p int, _s long")
    place = F.row_number().over(Window.partitionBy("_p").orderBy("_i", "_d"))
    numbers = materialise(ranged.join(F.broadcast(offsets), "_p").select("_i", "_d", (place + F.col("_s")).alias("_row")), "numbers")
    own = docs.withColumns({"_id": doc_id, "_digest": digest})
    match = (F.col("_id") == F.col("_i")) & (F.col("_d").isNull() | (F.col("_d") == F.col("_digest")))
    return own.join(numbers, match, "left").drop("_id", "_digest", "_i", "_d"), True


#: Rows and bytes of an Arrow batch at most: a worker holds a few batches at a time, whatever the texts' length.
BATCH_ROWS, BATCH_BYTES = 2000, 8 << 20


def bounded_batches(spark: SparkSession) -> None:
    """Smaller Arrow batches for this session; both settings may change while it runs."""
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)):
        now = str(spark.conf.get(key)).rstrip("bB")
        if not now.isdigit() or int(now) <= 0 or int(now) > most:
            spark.conf.set(key, str(most))


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def map_rows(
    df: DataFrame,
    columns: Sequence[str],
    make: Callable[[], Callable[..., Iterable[Sequence[Sequence]]]],
    schema: StructType,
    chunk: int = CHUNK_ROWS,
) -> DataFrame:
    """Run Python over chunks of rows.

    ``make()`` runs once per task and returns a function that takes the listed
    columns of a chunk as Python lists and yields groups of output columns.
    """
    arrow = to_arrow_schema(schema)
    bounded_batches(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fn = make()
        for batch in batches:
            for at in range(0, batch.num_rows, chunk):
                part = batch.slice(at, chunk)
                for out in fn(*(part.column(i).to_pylist() for i in range(len(columns)))):
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(v, type=f.type) for v, f in zip(out, arrow, strict=True)], schema=arrow
                    )

    return df.select(*columns).mapInArrow(run, schema)


def finite_vectors(df: DataFrame, id_col: str, vec_col: str, drop_zero: bool) -> DataFrame:
    """Rows whose vector can take part: not null or empty, all components finite."""
    v = F.col(vec_col)
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf"))))
    keep = v.isNotNull() & (F.size(v) > 0) & ~bad & F.col(id_col).isNotNull()
    if drop_zero:
        keep = keep & F.exists(v, lambda x: x != 0)
    return df.where(keep).select(
        F.col(id_col).cast("long").alias("vec_id"), F.transform(v, lambda x: x.cast("double")).alias("vec")
    )


def as_matrix(column: pa.ChunkedArray | pa.Array, dim: int) -> np.ndarray:
    """A list column as a matrix; rows of another length are the caller's to keep out."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return np.asarray(column.flatten(), dtype=np.float64).reshape(-1, dim)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -35, 35)))


class Memo(dict):
    """A dict that computes what it lacks and starts anew when full."""

    def __init__(self, fn: Callable, most: int = 400_000):
        super().__init__()
        self.fn, self.most = fn, most

    def __missing__(self, key):
        if len(self) >= self.most:
            self.clear()
        out = self[key] = self.fn(key)
        return out
