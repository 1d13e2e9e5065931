"""The shared folder: where operators put written tables and model files that all executors read.

The folder is the one the cluster names in ``spark.checkpoint.dir``; only where that is unset and Spark runs
on this machine alone (local tests) a folder of this machine is set; on a cluster its absence is an error.  Model files go through ``pyarrow.fs``, so any store that
pyarrow knows will do; a store on this machine is memory-mapped in place.
"""

from __future__ import annotations

import os
import tempfile
import uuid

import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder's URI, set to a temporary one only where the session names none."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    known = sc.getCheckpointDir()
    if known is None:
        if named is None:
            if sc.master.split("[")[0] != "local":
                raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
            named = "file://" + tempfile.mkdtemp(prefix="termgrain-")
        sc.setCheckpointDir(named)
    elif named is None:
        named = os.path.dirname(known.rstrip("/"))  # Spark adds a folder of its own
    return named.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/termgrain/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """Writes a table into the shared folder and reads it back: what follows survives lost executors."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    if "://" not in uri and not uri.startswith("file:"):
        return pafs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return pafs.LocalFileSystem(), uri[5:] if not uri.startswith("file://") else uri[7:]
    return pafs.FileSystem.from_uri(uri)


def put_file(uri: str, parts: list) -> int:
    """Writes the parts to a new file and moves it into place, so that a retried task leaves a whole file."""
    fs, path = filesystem(uri)
    fs.create_dir(os.path.dirname(path), recursive=True)
    tmp = f"{path}.{uuid.uuid4().hex}.tmp"
    size = 0
    with fs.open_output_stream(tmp) as out:
        for part in parts:
            out.write(part)
            size += memoryview(part).nbytes
    fs.move(tmp, path)
    return size


def map_file(uri: str):
    """A buffer over the file: memory-mapped where the store is this machine's, else read."""
    import pyarrow as pa

    fs, path = filesystem(uri)
    if isinstance(fs, pafs.LocalFileSystem):
        return pa.memory_map(path).read_buffer() if os.path.getsize(path) else pa.py_buffer(b"")
    with fs.open_input_file(path) as f:
        return f.read_buffer()


#: Bytes of opened files that a worker keeps: those it read, and those it only mapped, which take addresses but no memory.
_KEPT_READ, _KEPT_MAPPED = 256 << 20, 64 << 30


def cached_file(uri: str, parse):
    """``parse`` of the file's buffer, or None where there is no file; looked up once and kept while the files a
    worker holds stay within a bound of bytes, the longest unused leaving first."""
    from .kernel import worker_cache

    cache = worker_cache().setdefault("files", {"held": {}, "bytes": 0})
    held = cache["held"]
    if uri in held:
        held[uri] = got = held.pop(uri)  # now the last
        return got[0]
    fs, path = filesystem(uri)
    if fs.get_file_info(path).is_file:
        buffer = map_file(uri)
        value, size = parse(buffer), buffer.size
    else:
        value, size = None, 0
    held[uri] = value, size + 256
    cache["bytes"] += size + 256
    bound = _KEPT_MAPPED if isinstance(fs, pafs.LocalFileSystem) else _KEPT_READ
    while cache["bytes"] > bound and len(held) > 1:
        cache["bytes"] -= held.pop(next(iter(held)))[1]
    return value


def free_name(df: DataFrame, name: str) -> str:
    """A column name that the table doesn't use, in any case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name
