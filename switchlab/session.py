"""Session helpers: the shared folder and tables staged in it."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import threading
import uuid
from collections import defaultdict
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_ROOTS: dict[str, str] = {}
_KEPT: dict[tuple[str, ...], str] = {}
_MAKING: dict[tuple[str, ...], threading.Lock] = defaultdict(threading.Lock)


def local_session(cores: int = 8, partitions: int = 8) -> SparkSession:
    """A session for tests and small runs."""
    conf = {"spark.sql.shuffle.partitions": str(partitions), "spark.sql.adaptive.enabled": "true", "spark.sql.session.timeZone": "UTC", "spark.ui.enabled": "false", "spark.driver.memory": "8g"}
    spark = SparkSession.builder.master(f"local[{cores}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def let_workers_import(spark: SparkSession) -> None:
    """Python workers find this package where the driver found it; a cluster without a shared path takes it by --py-files."""
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(filter(None, [root, env.get("PYTHONPATH", "")]))


def shared_root(spark: SparkSession) -> str:
    """What the session names in spark.checkpoint.dir; on a local master alone, a temporary folder where it names none."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if spark.sparkContext.master.split("[")[0] != "local":
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _ROOTS:
        _ROOTS[app] = tempfile.mkdtemp(prefix="switchlab-")
    return "file://" + _ROOTS[app]


CLEAN_UP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


_CLEANING: dict[str, list] = {}  # by application: how many threads are in ``no_files_left``, and what was set before
_CLEANING_LOCK = threading.Lock()


@contextmanager
def no_files_left(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of queries that are made and run in it go with the query, not when the driver happens to collect its garbage."""
    app = spark.sparkContext.applicationId
    with _CLEANING_LOCK:
        state = _CLEANING.setdefault(app, [0, spark.conf.get(CLEAN_UP, None)])
        state[0] += 1
        spark.conf.set(CLEAN_UP, "true")
    try:
        yield
    finally:
        with _CLEANING_LOCK:
            state[0] -= 1
            if not state[0]:  # the last thread
                del _CLEANING[app]
                spark.conf.unset(CLEAN_UP) if state[1] is None else spark.conf.set(CLEAN_UP, state[1])


def _write(df: DataFrame, path: str) -> None:
    """Writes a table once and leaves no shuffle files."""
    with no_files_left(df.sparkSession):
        df.write.parquet(path)


def staged(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read again: lineage ends here."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"
    _write(df, path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path  # type: ignore[attr-defined]
    return out


def unstaged(*frames: DataFrame) -> None:
    """Removes staged tables that no later plan reads."""
    for df in frames:
        target = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._staged_path)
        target.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(target, True)


def kept(spark: SparkSession, key: tuple[str, ...], make) -> DataFrame:  # noqa: ANN001
    """A table that ``make()`` gives, staged once per application and key."""
    full = (spark.sparkContext.applicationId, *key)
    with _MAKING[full]:  # threads that ask for the same table wait for it
        if full not in _KEPT:
            df = make()
            path = f"{shared_root(spark)}/{key[0]}-{uuid.uuid4().hex}"
            _write(df, path)
            _KEPT[full] = path
    return spark.read.parquet(_KEPT[full])


@atexit.register
def _clean() -> None:
    for root in _ROOTS.values():
        shutil.rmtree(root, ignore_errors=True)
