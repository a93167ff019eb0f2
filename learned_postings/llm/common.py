"""Session helpers shared by the operators of this subpackage."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own_dir: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor sees: spark.checkpoint.dir of the session.

    Only where the session names none and runs on one machine (local tests) a
    temporary folder is made; on a cluster a missing setting is an error.
    """
    given = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if given:
        return given.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_dir:
        _own_dir[app] = "file://" + tempfile.mkdtemp(prefix="shared-")
    return _own_dir[app]


def new_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"


_made: list[tuple[str, str]] = []  # (application, path) of the tables that stored() wrote


def stored(df: DataFrame, what: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, what)
    if not _made:
        atexit.register(_drop_all)
    _made.append((spark.sparkContext.applicationId, path))
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def written(spark: SparkSession) -> list[str]:
    """Tables of this application that stored() wrote and nothing deleted."""
    return [p for a, p in _made if a == spark.sparkContext.applicationId]


def drop_written(spark: SparkSession, but: list[str] = ()) -> None:
    """Delete the tables that stored() wrote, but some. For when what was made of them is written or no longer needed."""
    for path in set(written(spark)) - set(but):
        drop_path(spark, path)
        _made.remove((spark.sparkContext.applicationId, path))


def _drop_all() -> None:
    """At the end of the driver nothing reads its intermediate tables any more."""
    spark = SparkSession.getActiveSession()
    if spark is not None and not spark.sparkContext._jsc.sc().isStopped():
        drop_written(spark)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def ascii_lower(c):
    """Lower-case A-Z only."""
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def tokenizer_path(name: str) -> str:
    """Place of a public vocabulary file; the folder can be named by PUBLIC_TOKENIZERS_DIR."""
    folder = os.environ.get("PUBLIC_TOKENIZERS_DIR")
    if folder:
        return f"{folder}/{name}"
    from learned_postings import _tokenizer_assets

    return str(_tokenizer_assets.path(name))
