"""Make this package importable in Python workers of any session, and find the shared scratch folder."""

from __future__ import annotations

import atexit
import gc
import os
import shutil
import tempfile
import uuid
import zipfile
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"
_SHIPPED = "_ptree_spark_shipped"


def ship(spark: SparkSession) -> None:
    """Send a zip of the package to the workers, once per SparkContext, and bound the batches that go to Python: rows here
    are whole texts, and a batch is held several times over on its way."""
    sc = spark.sparkContext
    if spark.conf.get(_BATCH, "67108864b") == "67108864b":
        spark.conf.set(_BATCH, "8m")
    if getattr(sc, _SHIPPED, False):
        return
    top = Path(__file__).resolve().parent
    folder = tempfile.mkdtemp(prefix="ptree_spark_zip_")
    atexit.register(shutil.rmtree, folder, True)
    target = os.path.join(folder, "ptree_spark_pkg.zip")
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, f"{top.name}/{p.relative_to(top)}")
    sc.addPyFile(target)
    # Processes that plan a source's streams on the driver's machine see neither sys.path nor added files, only this.
    sc.environment["PYTHONPATH"] = os.pathsep.join(x for x in (target, sc.environment.get("PYTHONPATH", "")) if x)
    setattr(sc, _SHIPPED, True)


def scratch(spark: SparkSession) -> str:
    """The folder every executor can reach: spark.checkpoint.dir, or one of our own where it is unset (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    sc = spark.sparkContext
    own = getattr(sc, "_ptree_spark_scratch", None)
    if own is None:
        own = "file://" + tempfile.mkdtemp(prefix="ptree_spark_scratch_")
        atexit.register(shutil.rmtree, own[7:], True)
        sc._ptree_spark_scratch = own
    return own


def fresh_path(spark: SparkSession, name: str) -> str:
    """A new folder's name in the shared folder; what is written there is deleted when the driver ends, or by discard() before."""
    path = f"{scratch(spark)}/{name}-{uuid.uuid4().hex}"
    if not _MADE:
        atexit.register(_delete_all)
    _MADE.append(path)
    return path


_MADE: list[str] = []


def _delete_all() -> None:
    from pyarrow import fs

    for path in _MADE:
        try:
            files, root = fs.FileSystem.from_uri(path)
            info = files.get_file_info(root)
            if info.type == fs.FileType.Directory:
                files.delete_dir(root)
            elif info.type == fs.FileType.File:
                files.delete_file(root)
        except (OSError, pa.ArrowException):  # a store that Python does not reach, or gone already
            pass
    _MADE.clear()


def discard(*frames: DataFrame) -> None:
    """Deletes the files of tables that materialise() or stored_map() wrote, once nothing reads them any more."""
    for df in frames:
        if path := getattr(df, "_stored_at", None):
            spark = df.sparkSession
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)
            if path in _MADE:
                _MADE.remove(path)


def _stored(df: DataFrame, path: str) -> DataFrame:
    df._stored_at = path
    return df


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back: lineage is cut, and a lost executor loses nothing."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    forget(spark)
    return _stored(spark.read.schema(df.schema).parquet(path), path)


def forget(spark: SparkSession) -> None:
    """Lets Spark's cleaner drop the shuffle files of steps that are finished; it learns of them when the driver collects garbage,
    Python's references to plans first."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def stored_map(df: DataFrame, fn, schema, name: str) -> DataFrame:
    """materialise(df.mapInArrow(fn, schema), name), with the Parquet files written by the Python workers, which have the rows
    already. Each task writes under a name of its attempt and renames, so a retried task replaces its own file."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    typed = schema if isinstance(schema, T.StructType) else T._parse_datatype_string(schema)
    if not _python_reaches(path):
        return materialise(df.mapInArrow(fn, typed), name)
    arrow = to_arrow_schema(typed)

    def write(batches):
        import pyarrow.parquet as pq
        from pyarrow import fs
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        files, root = fs.FileSystem.from_uri(path)
        tmp, total, held, size, out = f"{root}/_{part}-{uuid.uuid4().hex}", 0, [], 0, None

        def flush():
            nonlocal out, held, size
            if held:
                if out is None:
                    files.create_dir(root, recursive=True)
                    stream = files.open_output_stream(tmp)
                    out = stream, pq.ParquetWriter(stream, arrow, compression="zstd", compression_level=1)
                out[1].write_table(pa.Table.from_batches(held))
                held, size = [], 0

        for b in fn(batches):
            if b.num_rows:
                b = pa.RecordBatch.from_arrays([b.column(f.name).cast(f.type) for f in arrow], schema=arrow)
                held.append(b)
                total, size = total + b.num_rows, size + b.nbytes
                if size > 8 << 20:
                    flush()
        flush()
        if out is not None:
            out[1].close()
            out[0].close()
            files.move(tmp, f"{root}/part-{part:07d}.parquet")
        yield pa.record_batch({"n": pa.array([total], pa.int64())})

    done = df.mapInArrow(write, "n long").agg(F.sum("n")).first()[0]
    forget(spark)
    return _stored(spark.read.schema(typed).parquet(path), path) if done else spark.createDataFrame([], typed)


def _python_reaches(path: str) -> bool:
    """Whether Python's file systems know the scheme of a path."""
    from pyarrow import fs

    try:
        fs.FileSystem.from_uri(path)
        return True
    except (pa.ArrowInvalid, pa.ArrowNotImplementedError, OSError):
        return False
