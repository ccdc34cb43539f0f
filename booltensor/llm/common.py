"""Shared plumbing of the training-data operators: tables, shared scratch folders, staged tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def short_batches(spark: SparkSession, rows: int = 1000) -> None:
    """At most so many rows in a batch between JVM and Python, unless the session has its own setting: texts are long.

    The setting stays for the session, since Spark reads it when a frame runs and not when it is made; it changes no result.
    """
    if spark.conf.get(BATCH) == "10000":
        spark.conf.set(BATCH, rows)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table, lazily."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``).

    Only where the session has none, as in local tests, is a temporary folder made and set.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = getattr(spark, "_own_shared_root", None)
        if not root:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            root = "file://" + tempfile.mkdtemp(prefix="shared-")
            spark._own_shared_root = root
            spark.sparkContext.setCheckpointDir(root)
    return root if "://" in root else f"file://{root}"


def scratch(spark: SparkSession, tag: str) -> str:
    """A new folder's URI below the shared root."""
    return f"{shared_root(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"


CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def staged(df: DataFrame, tag: str) -> DataFrame:
    """Cut lineage: write ``df`` as Parquet to the shared folder and read it back.

    Nothing needs the shuffle files of the write any more once the table is there, so Spark is told to remove them with it.
    """
    spark = df.sparkSession
    path, before = scratch(spark, tag), spark.conf.get(CLEAN, None)
    spark.conf.set(CLEAN, "true")
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.unset(CLEAN) if before is None else spark.conf.set(CLEAN, before)
    back = spark.read.schema(df.schema).parquet(path)
    back._staged_at = path
    return back


def free_name(df: DataFrame, name: str) -> str:
    """``name``, with underscores behind it until no column of ``df`` begins with it."""
    while any(c.lower().startswith(name) for c in df.columns):
        name += "_"
    return name


def dropped(*frames_or_uris) -> None:
    """Remove staged tables or folders that nothing reads any more."""
    for x in frames_or_uris:
        uri = x if isinstance(x, str) else getattr(x, "_staged_at", None)
        if uri:
            fs, path = pafs.FileSystem.from_uri(uri)
            if fs.get_file_info(path).type != pafs.FileType.NotFound:
                fs.delete_dir(path)


def put_file(uri: str, data: bytes) -> None:
    """Write one file as a whole: under another name first, then moved, so a task that runs twice leaves one file."""
    fs, path = pafs.FileSystem.from_uri(uri)
    fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
    part = f"{path}.{uuid.uuid4().hex}.part"
    with fs.open_output_stream(part) as out:
        out.write(data)
    fs.move(part, path)


def get_file(uri: str):
    """Random access to a file of any store that pyarrow reaches."""
    fs, path = pafs.FileSystem.from_uri(uri)
    return fs.open_input_file(path)


def docs_of(df: DataFrame, *more: str) -> DataFrame:
    """doc_id and text (null: empty), without whatever else the table holds."""
    return df.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), *more)


def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The batches of a task, after the last of which the worker, which later tasks reuse, gives its free memory back."""
    import ctypes
    import gc

    try:
        yield from batches
    finally:
        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):
            pass  # another C library


def map_rows(df: DataFrame, make, schema: str, chunk: int = 256) -> DataFrame:
    """``mapInArrow`` by chunks of rows: ``make()`` runs once a task and returns a function of columns (lists) that gives columns.

    Chunks bound memory where texts are long; each chunk leaves as a batch of its own.
    """
    short_batches(df.sparkSession)
    names = [x.split()[0] for x in schema.split(",")]
    arrow_schema = _arrow_schema(schema)

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fn = make()
        for batch in batches:
            for at in range(0, batch.num_rows, chunk):
                part = batch.slice(at, chunk)
                out = fn(*(c.to_pylist() for c in part.columns))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, arrow_schema.types, strict=True)], names=names)

    return df.mapInArrow(lambda batches: tidied(mapped(batches)), schema)


def map_filter(df: DataFrame, make, *cols: str, chunk: int = 512) -> DataFrame:
    """Rows of ``df``, with all their columns, for which a function of some columns says true; ``make()`` runs once a task."""

    short_batches(df.sparkSession)

    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fn = make()
        for batch in batches:
            for at in range(0, batch.num_rows, chunk):
                part = batch.slice(at, chunk)
                keep = fn(*(part.column(part.schema.get_field_index(c)).to_pylist() for c in cols))
                yield part.filter(pa.array(keep, pa.bool_()))

    return df.mapInArrow(lambda batches: tidied(mapped(batches)), df.schema)


def _arrow_schema(schema: str) -> pa.Schema:
    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "binary": pa.binary(), "double": pa.float64(), "boolean": pa.bool_(), "array<long>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32())}
    return pa.schema([(x.split()[0], kinds[x.split()[1]]) for x in schema.split(",")])
