"""Session helpers: the shared working folder and lineage cuts."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from contextvars import ContextVar
from pathlib import Path
from weakref import WeakKeyDictionary

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: dict[str, str] = {}
_WRITTEN: WeakKeyDictionary[DataFrame, str] = WeakKeyDictionary()
#: Paths that the innermost `scratch` block has written so far.
_SCRATCH: ContextVar[set[str] | None] = ContextVar("scratch", default=None)
#: With it Spark removes an execution's shuffle files when that ends, not when the driver happens to collect its garbage.
_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors both see.

    The cluster names it in ``spark.checkpoint.dir``. Only where that is unset and all runs in one
    process (``local`` masters, as in tests) a temporary folder is used, which goes when the process
    ends; on a cluster a missing setting is an error.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("a cluster must name a shared folder in spark.checkpoint.dir")
    if "dir" not in _OWN:
        own = tempfile.mkdtemp(prefix="rankprobe-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
        _OWN["dir"] = "file://" + own
    return _OWN["dir"]


def fresh_path(spark: SparkSession, name: str) -> str:
    """A path of its own below the shared folder."""
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet below the shared folder and read it again.

    Cuts the lineage: what follows never recomputes ``df``, and survives lost executors. The shuffle
    files of the write go with it, as nothing reads them again.
    """
    spark = df.sparkSession
    path = fresh_path(spark, name)
    before = spark.conf.get(_CLEAN, None)
    spark.conf.set(_CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        if before is None:
            spark.conf.unset(_CLEAN)
        else:
            spark.conf.set(_CLEAN, before)
    table = spark.read.schema(df.schema).parquet(path)
    _WRITTEN[table] = path
    if (paths := _SCRATCH.get()) is not None:
        paths.add(path)
    return table


def discard(table: DataFrame | None) -> None:
    """Remove a table that `materialise` wrote and that nothing reads any more; others are left alone."""
    path = _WRITTEN.pop(table, None) if table is not None else None
    if path is not None:
        _remove(table.sparkSession, path)


def _remove(spark: SparkSession, path: str) -> None:
    context = spark.sparkContext
    place = context._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(context._jsc.hadoopConfiguration()).delete(place, True)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """A block whose materialised tables go at its end, but for those given to the function that it yields.

    What leaves the block must be such a table, as no other can be computed after it.
    """
    paths: set[str] = set()
    outer = _SCRATCH.set(paths)
    kept: set[str] = set()

    def keep(table: DataFrame) -> DataFrame:
        kept.add(_WRITTEN[table])
        return table

    try:
        yield keep
    finally:
        _SCRATCH.reset(outer)
        for path in paths - kept:
            _remove(spark, path)
        if (around := _SCRATCH.get()) is not None:
            around |= kept


def ship_code(spark: SparkSession) -> None:
    """Give this package to the Python workers, once per session's context."""
    context = spark.sparkContext
    if _OWN.get("shipped") == context.applicationId:
        return
    top = Path(__file__).resolve().parent
    archive = Path(tempfile.mkdtemp(prefix="rankprobe-code-")) / "rankprobe.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, p.relative_to(top.parent))
    context.addPyFile(str(archive))
    _OWN["shipped"] = context.applicationId


def map_arrow(df: DataFrame, function: Callable, schema: str) -> DataFrame:
    """``mapInArrow`` of a module's function, whose module the workers then have."""
    ship_code(df.sparkSession)
    return df.mapInArrow(function, schema)


def small(df: DataFrame, rows: int = 1_000_000) -> DataFrame:
    """``df`` with a broadcast hint if it has at most so many rows, else as it is (joined by a shuffle)."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


#: Tasks that the rows of one key are dealt to where a key may be very frequent.
SALTS = 16


def beside(rows: DataFrame, key: str, spread: str, first: dict[str, Column], whole: dict[str, Column], where: str | None = None) -> DataFrame:
    """Each row with aggregates over all rows that share its ``key`` (of keys that meet ``where``).

    A key's rows are dealt to SALTS tasks by the column ``spread``: ``first`` aggregates within each of
    them, ``whole`` over these parts, and every part meets a copy of the outcome, so no task gets all
    rows of a frequent key. Rows with a null key go.
    """
    salted = rows.withColumn("_salt", F.pmod(F.xxhash64(spread), F.lit(SALTS)).cast("int"))
    parts = salted.groupBy(key, "_salt").agg(*(c.alias(n) for n, c in first.items()))
    found = parts.groupBy(key).agg(*(c.alias(n) for n, c in whole.items()), F.collect_list("_salt").alias("_salts"))  # SALTS at most
    found = found if where is None else found.where(where)
    return salted.join(found.withColumn("_salt", F.explode("_salts")).drop("_salts"), [key, "_salt"]).drop("_salt")
