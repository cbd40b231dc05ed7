"""Session helpers: where shared state goes and how lineage is cut.

Every iterative operator writes its round state as a Parquet table in the folder that
the cluster names in ``spark.checkpoint.dir``.  A lost executor then costs one re-read,
never a replay of the rounds before, and plans stay short.
"""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterable, Iterator
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``; a temporary one only in local mode without it."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    if "dir" not in _LOCAL:
        _LOCAL["dir"] = tempfile.mkdtemp(prefix="spanforest-")
        atexit.register(shutil.rmtree, _LOCAL["dir"], ignore_errors=True)
    return _LOCAL["dir"]


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def stage(df: DataFrame, name: str = "stage") -> DataFrame:
    """Writes ``df`` as Parquet in the shared folder and reads it back: the lineage ends there."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def drop_stage(df: DataFrame | None) -> None:
    """Deletes the files of a table made by :func:`stage`, once nothing reads it any more."""
    path = getattr(df, "_staged_at", None)
    if path:
        spark = df.sparkSession
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def side_by_side(spark: SparkSession, work: Callable, items: Iterable, at_once: int = 4) -> list:
    """``work`` of each item, in order.  Up to ``at_once`` run as Spark jobs at a time: steps of few tasks then do not
    leave the other cores idle."""
    with ThreadPoolExecutor(at_once) as pool:
        return list(pool.map(inheritable_thread_target(spark)(work), items))


#: Edges that tasks which hold a whole graph may hold together, as two of them can meet in one executor.
ROOM = 1 << 25
_room = threading.Condition()
_taken: list[int] = []


@contextlib.contextmanager
def heavy(edges: int) -> Iterator[None]:
    """Waits until a task that holds so many edges has room beside the others of this driver; one has always room alone."""
    with _room:
        _room.wait_for(lambda: not _taken or sum(_taken) + edges <= ROOM)
        _taken.append(edges)
    try:
        yield
    finally:
        with _room:
            _taken.remove(edges)
            _room.notify_all()
