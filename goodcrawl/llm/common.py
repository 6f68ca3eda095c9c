"""Shared helpers: stored intermediate tables, row numbers, two-level prefix sums, size-checked joins."""

from __future__ import annotations

import tempfile
import uuid
import zipfile
from contextlib import contextmanager
from contextvars import ContextVar
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A side of at most this many narrow rows may be broadcast; beyond it the join shuffles.
BROADCAST_ROWS = 500_000
#: White space of the text contracts.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

_own_dir: dict[str, str] = {}
_shipped: set[str] = set()


class Scratch(list):
    """Tables stored while a ``scratch`` block of this thread is open."""

    def drop(self, *keep: DataFrame) -> None:
        """Remove the tables but those kept, which go to the block around, if there is one."""
        kept = {df._stored_at for df in keep}
        discard(*[df for df in self if df._stored_at not in kept and not getattr(df, "_gone", False)])
        self[:] = [df for df in self if df._stored_at in kept]


_open: ContextVar[Scratch | None] = ContextVar("scratch", default=None)


@contextmanager
def scratch():
    """Gathers the tables that are stored inside, so that their maker can remove those its result doesn't read."""
    own, outer = Scratch(), _open.get()
    token = _open.set(own)
    try:
        yield own
    finally:
        _open.reset(token)
        if outer is not None:
            outer.extend(own)


def settled(df: DataFrame, name: str, own: Scratch) -> DataFrame:
    """``df`` stored, and all that was stored for it removed."""
    out = stored(df, name)
    own.drop(out)
    return out


def ship(spark: SparkSession) -> None:
    """Send this package to the executors' Python, once an application."""
    sc = spark.sparkContext
    if sc.applicationId not in _shipped:
        _shipped.add(sc.applicationId)
        root = Path(__file__).resolve().parents[2]
        base = Path(tempfile.mkdtemp(prefix="goodcrawl-code-"))
        with zipfile.ZipFile(base / "goodcrawl_code.zip", "w") as z:
            for f in sorted((root / "goodcrawl").rglob("*.py")):
                z.write(f, f.relative_to(root))
        sc.addPyFile(str(base / "goodcrawl_code.zip"))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` of the session.

    Unset in a local session (tests): a temporary folder. Unset on a cluster: an error, since no folder is known to be shared.
    """
    if found := spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None):
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_dir:
        _own_dir[app] = "file://" + tempfile.mkdtemp(prefix="goodcrawl-")
    return _own_dir[app]


def stored(df: DataFrame, name: str, compression: str = "zstd") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    ship(spark)
    path = f"{shared_dir(spark)}/goodcrawl/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", compression).parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._stored_at = path
    if (own := _open.get()) is not None:
        own.append(back)
    return back


def discard(*frames: DataFrame) -> None:
    """Remove stored tables that nothing reads any more."""
    for df in frames:
        jvm = df.sparkSession._jvm
        path = jvm.org.apache.hadoop.fs.Path(df._stored_at)
        path.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(path, True)
        df._gone = True


def numbered(docs: DataFrame, columns: dict[str, str | Column], name: str) -> DataFrame:
    """Stored table of the given columns with ``rid``, a number that is unique in each row.

    The number is fixed once the table is written, so repeated rows and null ids stay apart.
    """
    picked = [(docs[c] if isinstance(c, str) else c).alias(k) for k, c in columns.items()]
    return stored(docs.select(F.monotonically_increasing_id().alias("rid"), *picked), name)


def running_total(df: DataFrame, keys: list[str], chunk: str, order: list[str], value: str, out: str) -> DataFrame:
    """Exclusive running sum of ``value`` in each ``keys`` group by (``chunk``, ``order``), without a task for a whole group.

    Sums of (keys, chunk) come first and are accumulated; rows are then summed inside their chunk only.
    """
    sums = df.groupBy(*keys, chunk).agg(F.sum(value).alias("_part"))
    before = Window.partitionBy(*keys).orderBy(chunk).rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("_before", F.coalesce(F.sum("_part").over(before), F.lit(0))).drop("_part")
    inside = Window.partitionBy(*keys, chunk).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    rows = df.withColumn("_inside", F.coalesce(F.sum(value).over(inside), F.lit(0)))
    return rows.join(sums, [*keys, chunk]).withColumn(out, F.col("_before") + F.col("_inside")).drop("_before", "_inside")


def bounded(ids: DataFrame) -> DataFrame:
    """``ids``, broadcast if its counted rows are few, else as it is (the join then shuffles)."""
    return F.broadcast(ids) if ids.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else ids


def only(rows: DataFrame, ids: DataFrame, key: str = "rid") -> DataFrame:
    """Rows whose key is in ``ids`` (a stored, narrow table)."""
    return rows.join(bounded(ids.select(key)), key, "left_semi")


def without(rows: DataFrame, ids: DataFrame, key: str = "rid") -> DataFrame:
    """Rows whose key is not in ``ids`` (a stored, narrow table)."""
    return rows.join(bounded(ids.select(key)), key, "left_anti")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
