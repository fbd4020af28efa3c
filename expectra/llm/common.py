"""Shared helpers: the shared work folder, materialised tables, Arrow text access."""

from __future__ import annotations

import atexit
import ctypes
import gc
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterable, Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Lower-cases A-Z and turns every byte outside words of digits, letters and non-ASCII into a space.
WORD_BYTES = bytes(
    b + 32 if 0x41 <= b <= 0x5A else b if b >= 0x80 or 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A else 0x20
    for b in range(256)
)


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only where driver and executors are one
    process (local mode, as in tests) may it be unset; on a cluster that is an error."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = f"file://{tempfile.gettempdir()}/checkpoints/{spark.sparkContext.applicationId}"
    return root.rstrip("/")


def ship(spark: SparkSession) -> None:
    """Makes this package importable on Python workers, whatever their path: sent once per application as a zip."""
    sc = spark.sparkContext
    if any(str(f).endswith("expectra_workers.zip") for f in sc.listFiles):
        return
    root = Path(__file__).resolve().parents[1]
    folder = tempfile.mkdtemp()
    atexit.register(shutil.rmtree, folder, True)
    target = Path(folder) / "expectra_workers.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f.relative_to(root.parent).as_posix())
    sc.addPyFile(str(target))


def _delete(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # noqa: BLE001 - the session may be gone at exit; the folder is scratch
        pass


def work_folder(spark: SparkSession, tag: str) -> str:
    """A fresh folder under the shared root, deleted when the driver process ends."""
    path = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
    atexit.register(_delete, spark, path)
    return path


def materialize(df: DataFrame, tag: str, **options: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and survives lost executors. ``options`` are the writer's."""
    spark = df.sparkSession
    path = work_folder(spark, tag)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def discard(*frames: DataFrame | None) -> None:
    """Deletes tables that ``materialize`` wrote, once nothing reads them any more."""
    for df in frames:
        if df is not None:
            folders = {f.rsplit("/", 1)[0] for f in df.inputFiles()}
            if len(folders) == 1:
                _delete(df.sparkSession, folders.pop())


def holdout(id_col: str, modulus: int) -> Column:
    """crc32 of the id written as text, modulo ``modulus``."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % F.lit(modulus)


def as_bytes(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column; null becomes empty."""
    return [b"" if x is None else x for x in column.cast(pa.large_binary()).to_pylist()]


def as_text(column: pa.Array) -> list[str]:
    """A string column as Python strings; null becomes empty."""
    return ["" if x is None else x for x in column.to_pylist()]


def slices(batches: Iterable[pa.RecordBatch], rows: int = 2000) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches, so that a batch's Python objects stay small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def release() -> None:
    """Gives back to the system what a reused worker's earlier tasks freed; the C library keeps it otherwise."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not glibc
        pass


def fits_driver(df: DataFrame, size: Column, limit: int) -> tuple[int, int, bool]:
    """Rows, bytes and whether both stay under ``limit`` bytes (one aggregate, no rows collected)."""
    n, total = df.agg(F.count(F.lit(1)), F.coalesce(F.sum(size), F.lit(0))).first()
    return n, int(total), int(total) + 16 * n <= limit
