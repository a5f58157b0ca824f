"""Shared helpers of the training-data operators.

Nothing here collects rows: staged tables go to the shared folder that the
session names in ``spark.checkpoint.dir`` so that every executor can read them
again and a lost executor costs only its own tasks.
"""

from __future__ import annotations

import atexit
import ctypes
import os
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator
from functools import wraps

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL_ROOTS: dict[str, str] = {}
_ROOTS: dict[str, SparkSession] = {}


def shared_root(spark: SparkSession) -> str:
    """The folder all executors share; on a local master alone a temporary one where none is configured."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if spark.sparkContext.master.split("[")[0] != "local":
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL_ROOTS:
        _LOCAL_ROOTS[app] = tempfile.mkdtemp(prefix="shared-stage-")
    return "file://" + _LOCAL_ROOTS[app]


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh path below the application's part of the shared folder."""
    app = spark.sparkContext.applicationId
    root = f"{shared_root(spark)}/staged-{app}"
    _ROOTS[root] = spark
    return f"{root}/{name}-{uuid.uuid4().hex}"


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and fixes row order of a partition."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.mode("overwrite").option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path  # type: ignore[attr-defined]
    return out


def drop_path(spark: SparkSession, path: str) -> None:
    """Remove a path through the file system that it names, whichever that is."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def drop(*frames: DataFrame | None) -> None:
    """Remove staged tables that no later plan reads."""
    for df in frames:
        path = getattr(df, "_staged_path", None)
        if path:
            drop_path(df.sparkSession, path)


@atexit.register
def _clean() -> None:
    """What an application has staged goes when its driver ends; lazy results may read it until then."""
    import contextlib
    import shutil

    for root, spark in _ROOTS.items():
        with contextlib.suppress(Exception):  # the session may have ended before
            drop_path(spark, root)
        if root.startswith(("file:", "/")):
            shutil.rmtree(root.removeprefix("file://").removeprefix("file:"), ignore_errors=True)
    for root in _LOCAL_ROOTS.values():
        shutil.rmtree(root, ignore_errors=True)


def fresh(columns: Iterable[str], *names: str) -> list[str]:
    """The names, each lengthened until no column has it (case ignored), so that a table's own columns can't clash."""
    taken = {c.lower() for c in columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        out.append(name)
    return out


def named(columns: Iterable[str]) -> list[F.Column]:
    return [F.col("`" + c.replace("`", "``") + "`") for c in columns]


def few(df: DataFrame, most: int) -> DataFrame:
    """``df`` to be broadcast where a count shows ``most`` rows or fewer, else as it is."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parts(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def data_parts(spark: SparkSession, n_rows: int, rows_per_part: int) -> int:
    """Partitions that follow the data: at least the session's, more where rows call for it."""
    return max(parts(spark), -(-n_rows // rows_per_part))


def only(df: DataFrame, columns: Iterable[str]) -> DataFrame:
    """The named columns alone, so that extra columns can't clash with the operator's own."""
    return df.select(*[F.col(f"`{c}`") for c in columns])


def component_labels(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Smallest node reachable over undirected ``links(a, b)``; returns ``(node, root)`` for linked nodes.

    Each round takes the smallest label among neighbours and then follows the
    label's own label (pointer jumping), so rounds grow with the logarithm of a
    component's diameter. Every step is a keyed join or a partial aggregate and
    is staged; the driver sees one boolean a round.
    """
    both = stage(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    label = stage(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("root")), "labels")
    for _ in range(max_rounds):
        near = both.join(label, both.b == label.node).groupBy(F.col("a").alias("n2")).agg(F.min("root").alias("m"))
        hooked = label.join(near, label.node == near.n2).select("node", F.col("root").alias("old"), F.least("root", "m").alias("root"))
        hooked = stage(hooked, "hooked")
        up = hooked.select(F.col("node").alias("r"), F.col("root").alias("rr"))
        jumped = stage(hooked.join(up, hooked.root == up.r, "left").select("node", F.least("root", F.coalesce("rr", "root")).alias("root"), (F.col("old") != F.least("root", F.coalesce("rr", "root"))).alias("moved")), "labels")
        moved = not jumped.filter("moved").isEmpty()
        drop(label, hooked)
        label = jumped
        if not moved:
            break
    else:
        raise RuntimeError("components did not settle")
    drop(both)
    return label.select("node", "root")


Work = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]


def lean(work: Work) -> Work:
    """``work`` for ``mapInArrow``; a worker process, which lives on, gives what it has freed back to the machine when its task ends."""

    @wraps(work)
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from work(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim:
                trim(0)

    return run


def slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Batches of ``rows`` rows at most, so that few texts are Python objects at a time."""
    for b in batches:
        for k in range(0, b.num_rows, rows):
            yield b.slice(k, rows)


def env_once() -> None:
    """Settings of a worker process: one thread a task."""
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    os.environ.setdefault("RAYON_NUM_THREADS", "1")
