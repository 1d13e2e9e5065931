"""Results that several steps read again: computed once, in the folder the cluster names for checkpoints."""

from __future__ import annotations

import tempfile
import uuid
from urllib.parse import urlparse

from pyspark.sql import DataFrame

#: While a table is written, its exchanges' files go when the table stands.
_RELEASE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def _named(spark) -> None:
    """Makes sure that the session has a folder for checkpoints."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and sc.master.split("[")[0] != "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or "file://" + tempfile.mkdtemp(prefix="termgrain-"))


def materialize(df: DataFrame) -> DataFrame:
    """Cuts the plan here by a reliable checkpoint; lost executors don't undo it."""
    _named(df.sparkSession)
    return df.checkpoint()


def mapped_folder(spark) -> str | None:
    """A new folder beside the checkpoints, as a path that executors can map files of; None where the store has no such paths."""
    _named(spark)
    uri = urlparse(spark.sparkContext.getCheckpointDir())
    return f"{uri.path.rstrip('/')}/files-{uuid.uuid4().hex}" if uri.scheme in ("", "file") else None


def written(df: DataFrame) -> DataFrame:
    """As ``materialize`` for large tables: columns in Parquet, a fraction of a checkpoint's size, of which later steps read
    only those they need."""
    spark = df.sparkSession
    _named(spark)
    path = f"{spark.sparkContext.getCheckpointDir()}/table-{uuid.uuid4().hex}"
    before = spark.conf.get(_RELEASE, None)
    spark.conf.set(_RELEASE, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(_RELEASE) if before is None else spark.conf.set(_RELEASE, before)
    return spark.read.schema(df.schema).parquet(path)


def dropped(spark, *what: DataFrame | str) -> None:
    """Deletes tables of ``written`` and folders of ``mapped_folder`` that no later step reads."""
    for path in [p for w in what for p in ([w] if isinstance(w, str) else {f.rsplit("/", 1)[0] for f in w.inputFiles()})]:
        if path.rsplit("/", 1)[-1].startswith(("table-", "files-")):
            at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
