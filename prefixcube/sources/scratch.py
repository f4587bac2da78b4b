"""The shared folder for rounds of external sweeps."""

from __future__ import annotations

import atexit
import hashlib
import tempfile
import uuid
from collections.abc import Iterable
from urllib.parse import quote, unquote

from pyspark.sql import DataFrame, SparkSession

_made: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which driver and executors share.

    Where none is set it is one in the warehouse; in local mode, where one
    machine is all there is, a temporary one.
    """
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        local = spark.sparkContext.master.startswith("local")
        top = tempfile.mkdtemp(prefix="prefixcube-") if local else f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_prefixcube"
        spark.conf.set("spark.checkpoint.dir", top)
    return top.rstrip("/")


def scratch_dir(spark: SparkSession) -> str:
    """A new folder in the shared one."""
    path = f"{shared_dir(spark)}/sweep-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def _fs(spark: SparkSession, path: str):
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), target


def exists(spark: SparkSession, path: str) -> bool:
    fs, target = _fs(spark, path)
    return bool(fs.exists(target))


def remove(spark: SparkSession, path: str) -> None:
    fs, target = _fs(spark, path)
    fs.delete(target, True)


def park(rows: DataFrame, path: str) -> None:
    """Write rows; a rerun replaces what an earlier attempt left."""
    rows.write.mode("overwrite").parquet(path)


def complete(spark: SparkSession, path: str) -> bool:
    return exists(spark, f"{path}/_SUCCESS")


def unpark(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def claim(spark: SparkSession, folder: str, manifest: str, parts: Iterable[str]) -> None:
    """Make ``folder`` the place of the run that ``manifest`` describes: parts of any other run are removed first."""
    fs, target = _fs(spark, f"{folder}/manifest.json")
    if fs.exists(target):
        stream = fs.open(target)
        try:
            if spark.sparkContext._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8") == manifest:
                return
        finally:
            stream.close()
    for p in parts:
        remove(spark, f"{folder}/{p}")
    out = fs.create(target, True)
    out.write(bytearray(manifest, "utf-8"))
    out.close()


def fingerprint(spark: SparkSession, files: Iterable[str]) -> str:
    """A digest of files with their sizes and times; each folder is listed once."""
    wanted, digest = set(files), hashlib.sha256()
    for top in sorted({f.rpartition("/")[0] for f in wanted}):
        fs, target = _fs(spark, unquote(top))
        for s in sorted(fs.listStatus(target), key=lambda s: s.getPath().toString()):
            name = s.getPath().toString()
            if f"{top}/{quote(s.getPath().getName())}" in wanted or name in wanted or f"{top}/{s.getPath().getName()}" in wanted:
                digest.update(f"{name} {s.getLen()} {s.getModificationTime()}\n".encode())
    return digest.hexdigest()


def _tidy() -> None:
    for spark, path in _made:
        try:
            remove(spark, path)
        except Exception:  # the session has ended before the interpreter
            return


atexit.register(_tidy)
