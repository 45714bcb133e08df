"""Session-level helpers shared by every module: shared scratch tables and sizing."""

from __future__ import annotations

import atexit
import ctypes
import gc
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Shuffle files are removed when the query that made them ends. A write's plan is never run again, so that is safe for it.
BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"
WHILE_WRITING = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", BATCH_ROWS: "1024"}
#: How to empty the caches that an operator keeps in a Python worker.
KEPT: dict[str, Callable[[], None]] = {}
_CREATED: list[tuple[SparkSession, str]] = []


def shared_root(spark: SparkSession) -> str:
    """Folder that the driver and all executors share.

    The cluster names it in ``spark.checkpoint.dir``. Only where that is unset, and the
    master is local, a folder of this machine is made and set as checkpoint dir.
    """
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    sc = spark.sparkContext
    known = sc._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder shared by driver and executors")
    root = tempfile.mkdtemp(prefix="sparkcover-")
    sc.setCheckpointDir(root)
    _CREATED.append((spark, root))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def scratch_path(spark: SparkSession, tag: str) -> str:
    """A new path below the shared folder, removed when the driver ends."""
    path = f"{shared_root(spark)}/sparkcover/{tag}-{uuid.uuid4().hex[:12]}"
    _CREATED.append((spark, path))
    return path


@contextmanager
def _settings(spark: SparkSession, wanted: dict[str, str]) -> Iterator[None]:
    before = {k: spark.conf.get(k, None) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def collect_small(df: DataFrame) -> list:
    """``df.collect()`` with small Arrow batches for its Python tasks."""
    with _settings(df.sparkSession, {BATCH_ROWS: WHILE_WRITING[BATCH_ROWS]}):
        return df.collect()


def trim(owner: str = "") -> None:
    """At either end of a Python task: empty what operators other than ``owner`` keep in this worker, and give freed memory back to the system. Workers live on through all stages."""
    for name, empty in KEPT.items():
        if name != owner:
            empty()
    gc.collect()
    pa.default_memory_pool().release_unused()
    give = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if give:
        give(0)


def materialize(df: DataFrame, tag: str, codec: str = "snappy", batch: int | None = None) -> DataFrame:
    """Cut lineage: write ``df`` as Parquet in the shared folder and read it back.

    Unlike a cache it survives lost executors, and unlike a checkpoint it keeps columnar
    pruning and gives the planner true sizes. The shuffle files behind it go as soon as it is written, and
    Python tasks get small batches, which bounds what Arrow holds outside the heap; ``batch`` is for narrow rows.
    """
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    with _settings(spark, WHILE_WRITING | ({BATCH_ROWS: str(batch)} if batch else {})):
        df.write.option("compression", codec).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package, wherever the driver was started: once per application."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    package = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="sparkcover-")) / "sparkcover_package.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(package.rglob("*.py")):
            z.write(f, f.relative_to(package.parent).as_posix())
    sc.addPyFile(str(target))
    _SHIPPED.add(sc.applicationId)


def drop_scratch(*frames: DataFrame) -> None:
    """Delete tables made by ``materialize`` that nothing reads any more."""
    for df in frames:
        for f in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            if "/sparkcover/" in f:
                delete_path(df.sparkSession, f)


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of finished queries now, not at some later collection of garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def delete_path(spark: SparkSession, path: str) -> None:
    """Remove a scratch folder through Hadoop's file system, whatever store it is on."""
    jvm = spark.sparkContext._jvm
    hadoop_path = jvm.org.apache.hadoop.fs.Path(path)
    hadoop_path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop_path, True)


@atexit.register
def _cleanup() -> None:
    for spark, path in reversed(_CREATED):
        try:
            delete_path(spark, path)
        except Exception:  # the session may be gone: the folder is then left to its owner
            return


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bucket_of(key: Column, buckets: int) -> Column:
    """Stable bucket number in [0, buckets) from any column."""
    return F.pmod(F.xxhash64(key), F.lit(buckets)).cast("int")


def positions(df: DataFrame, keys: list[str], order: list[str], rows: int, out: str = "position",
              bucket_rows: int = 256, then: tuple[str, ...] = ()) -> DataFrame:
    """Gapless position from 0 within each value of ``keys``, without one task per key.

    Rows are ordered by (md5 of ``order``, ``order``), an even shuffle. A bucket is a range of md5
    values. Counts of (keys, bucket) are
    summed with map-side combine, turned into offsets by a two-level prefix sum, and only rows
    of one bucket are ranked together, so a key that holds a third of all rows is spread over
    its buckets. ``order`` must identify a row within its key up to repeated rows, which follow ``then``.
    """
    from pyspark.sql import Window

    buckets = max(1, -(-rows // bucket_rows))
    wide = max(1, int(buckets ** 0.5))
    b, s, n, before = "__bucket", "__super", "__n", "__before"
    text = F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in order])
    h = "__md5"
    tagged = df.withColumn(h, F.md5(text.cast("binary")))
    tagged = tagged.withColumn(b, F.floor(F.conv(F.substring(h, 1, 8), 16, 10).cast("long") * buckets / (1 << 32)).cast("long"))
    counts = tagged.groupBy(*keys, b).agg(F.count(F.lit(1)).alias(n)).withColumn(s, F.floor(F.col(b) / wide))
    supers = counts.groupBy(*keys, s).agg(F.sum(n).alias("__sn"))
    up_to = Window.partitionBy(*keys).orderBy(s).rowsBetween(Window.unboundedPreceding, -1)
    supers = supers.withColumn("__sbefore", F.coalesce(F.sum("__sn").over(up_to), F.lit(0))).drop("__sn")
    inner = Window.partitionBy(*keys, s).orderBy(b).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("__inner", F.coalesce(F.sum(n).over(inner), F.lit(0)))

    def same(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
        renamed = right.select(*[F.col(c).alias(f"__r_{c}") for c in on], *[c for c in right.columns if c not in on])
        cond = None
        for c in on:
            one = left[c].eqNullSafe(renamed[f"__r_{c}"])
            cond = one if cond is None else cond & one
        return left.join(renamed, cond).drop(*[f"__r_{c}" for c in on])

    offsets = same(offsets, supers, [*keys, s]).select(*keys, b, (F.col("__inner") + F.col("__sbefore")).alias(before))
    ranked = tagged.withColumn(out, F.row_number().over(Window.partitionBy(*keys, b).orderBy(h, *[F.col(c).asc_nulls_last() for c in [*order, *then]])) - 1).drop(h)
    joined = same(ranked, offsets, [*keys, b])
    return joined.withColumn(out, (F.col(out) + F.col(before)).cast("long")).drop(b, before)
