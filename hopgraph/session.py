"""Session profile, and the shared folder in which intermediate tables are cut off from their lineage."""

from __future__ import annotations

import getpass
import tempfile
import threading
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Settings a new session gets; a session that the caller has started is used as it is.
PROFILE = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
    "spark.ui.enabled": "false",
}


def get_session(cpus: int | str = "*", shuffle_partitions: int = 8, **conf: str) -> SparkSession:
    """The running session, or else a local one with the profile of this module."""
    if (active := SparkSession.getActiveSession()) is not None:
        return active
    builder = SparkSession.builder.master(f"local[{cpus}]").appName("hopgraph")
    for key, value in {**PROFILE, "spark.sql.shuffle.partitions": str(shuffle_partitions), **conf}.items():
        builder = builder.config(key, value)
    session = builder.getOrCreate()
    session.sparkContext.setLogLevel("ERROR")
    return session


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir, which every executor reaches.

    A local folder is made and set only where the session names none and runs in one process, as in tests; on a
    cluster that is an error, as executors would write to folders of their own.
    """
    context = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if (held := context._jsc.sc().getCheckpointDir()).isDefined():
        return held.get().rstrip("/")
    if not context.master.startswith("local") or context.master.startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that every executor reaches")
    own = tempfile.mkdtemp(prefix=f"hopgraph-{getpass.getuser()}-")
    context.setCheckpointDir(f"file://{own}")
    return context._jsc.sc().getCheckpointDir().get().rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    """A path in the shared folder that nothing has used yet."""
    return f"{shared_dir(spark)}/hopgraph-{tag}-{uuid.uuid4().hex}"


_recorders = threading.local()


@contextmanager
def recording() -> Iterator[list[str]]:
    """The paths of the tables that `stage` writes within the block, in this thread."""
    stack = _recorders.__dict__.setdefault("stack", [])
    made: list[str] = []
    stack.append(made)
    try:
        yield made
    finally:
        # by place, as lists of equal paths are equal
        del stack[next(k for k, x in enumerate(stack) if x is made)]


def stage(df: DataFrame, tag: str) -> DataFrame:
    """Write `df` as Parquet to the shared folder and read it back.

    Cuts the lineage like a reliable checkpoint, in a columnar form that later scans can prune, and
    survives the loss of any executor.
    """
    path = new_path(df.sparkSession, tag)
    df.write.parquet(path)
    for made in _recorders.__dict__.get("stack", ()):
        made.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop_tables(spark: SparkSession, paths: list[str]) -> None:
    """Delete staged tables by their paths."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    for path in paths:
        if "/hopgraph-" in path:
            place = jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(conf).delete(place, True)


def discard(spark: SparkSession, *frames: DataFrame) -> None:
    """Delete the staged tables that `frames` read, which no later plan may read."""
    drop_tables(spark, sorted({f.rsplit("/", 1)[0] for frame in frames for f in frame.inputFiles()}))
