"""Reading and writing of tables and traces."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid
import weakref
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schema import TABLES, Trace


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", **options: str) -> DataFrame:
    """Lineage rows from Parquet, ORC, JSON or CSV with a header, in the fixed schema."""
    reader = spark.read.schema(TABLES["lineage"]).options(**({"header": "true"} if fmt == "csv" else {}), **options)
    return reader.format(fmt).load(path)


def write_trace(trace: Trace, folder: str, mode: str = "errorifexists") -> None:
    """A Parquet table for each part, rows of a trace side by side so that statistics prune by trace."""
    for name, rows in trace.tables().items():
        rows.repartition("trace_id").sortWithinPartitions("trace_id").write.mode(mode).parquet(f"{folder}/{name}")


def read_trace(spark: SparkSession, folder: str) -> Trace:
    return Trace(**{name: spark.read.schema(ddl).parquet(f"{folder}/{name}") for name, ddl in TABLES.items()})


def to_dot(edges: DataFrame) -> DataFrame:
    """A row of graph text for each edge of a lineage result."""
    line = F.concat(F.lit('"'), "src", F.lit('" -> "'), "dst", F.lit('" [label="'), "inv_id", F.lit('"];'))
    return edges.select("trace_id", line.alias("line"))


def to_json(edges: DataFrame) -> DataFrame:
    return edges.select("trace_id", F.to_json(F.struct("src", "inv_id", "dst")).alias("line"))


#: Runtime setting: exchange files go with the execution that made them.
_ONE_USE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Paths that this process made and hasn't deleted, and those of tables at hand.
_made: dict[str, SparkSession] = {}
_paths: weakref.WeakKeyDictionary[DataFrame, str] = weakref.WeakKeyDictionary()
_own: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``.

    Where that is unset a temporary folder stands in if the session is local, as
    in tests; a cluster has no other shared folder to offer, so there it raises.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    if not _own:
        _own.append(tempfile.mkdtemp(prefix="provtrail-"))
        atexit.register(shutil.rmtree, _own[0], True)
    return f"file://{_own[0]}"


def new_path(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that nobody else has; it is deleted when the process ends."""
    path = f"{shared_folder(spark)}/provtrail-{name}-{uuid.uuid4().hex}"
    if not _made:
        atexit.register(_clear)
    _made[path] = spark
    return path


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder through Hadoop's file systems."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    _made.pop(path, None)


def _clear() -> None:
    for path, spark in list(_made.items()):
        with contextlib.suppress(Exception):  # the session may be gone
            remove(spark, path)


@contextlib.contextmanager
def one_use(spark: SparkSession) -> Iterator[None]:
    """Executions that begin inside delete their exchange files at their end."""
    before = spark.conf.get(_ONE_USE, None)
    spark.conf.set(_ONE_USE, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(_ONE_USE)
        else:
            spark.conf.set(_ONE_USE, before)


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """The rows as a table in the shared folder: plans stay short, lost executors lose nothing.

    ``dropped`` deletes it; what a returned result still reads goes when the process ends.
    """
    spark = df.sparkSession
    path = new_path(spark, name)
    with one_use(spark):
        df.write.parquet(path)
    table = spark.read.schema(df.schema).parquet(path)
    _paths[table] = path
    return table


def dropped(*tables: DataFrame) -> None:
    """Delete the files of tables made by ``cut`` that nothing reads any more."""
    for table in tables:
        path = _paths.pop(table, None)
        if path:
            remove(table.sparkSession, path)
