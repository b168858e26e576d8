"""Pieces shared by the operators of this subpackage: tables kept in the shared folder, and distributed order.

``stash`` writes an intermediate table under the folder that ``spark.checkpoint.dir`` names (every executor sees it, a lost
executor does not take it along) and reads it back. ``slices`` and ``running`` give exact positions and running sums over a
total order without ever putting all rows into one task.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: ASCII white space separates words; everything else belongs to one.
WORD_GAP = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"

_written: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, folder: str, name: str, *columns: str) -> DataFrame:
    """The named columns of a Parquet table."""
    found = spark.read.parquet(f"{folder}/{name}.parquet")
    return found.select(*columns) if columns else found


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; only a local session (one machine, as in tests) may name none."""
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not named:
        if not context.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        named = tempfile.mkdtemp(prefix="twigspark-")
        context.setCheckpointDir(named)
    return named.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


def stash(df: DataFrame, name: str, codec: str = "snappy") -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage and fixes what was computed."""
    path = fresh_path(df.sparkSession, name)
    df.write.option("compression", codec).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@atexit.register
def _sweep() -> None:
    for spark, path in _written:
        try:
            jvm = spark.sparkContext._jvm
            place = jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)
        except Exception:  # the session is gone; what is left is the cluster's to clean
            return


#: Plans whose rows come in the same order and partitions each time they are computed.
_STEADY = {"Project", "Filter", "LogicalRelation", "LocalRelation"}


def settled(df: DataFrame, name: str = "input") -> DataFrame:
    """``df``, fit to be numbered by ``monotonically_increasing_id`` in several scans: a plain scan of files is as it stands, anything
    else is written to the shared folder first, since a second computation might number its rows otherwise."""
    todo = [df._jdf.queryExecution().analyzed()]
    while todo:
        plan = todo.pop()
        if plan.nodeName().split()[0] not in _STEADY or not plan.deterministic():
            return stash(df, name, "zstd")
        todo += [plan.children().apply(i) for i in range(plan.children().size())]
    return df


def shielded(df: DataFrame, *used: str) -> DataFrame:
    """``df`` with every column but the ``used`` ones (the first of each name) under a name no operator uses; ``toDF(*df.columns)``
    names the result as before. So a user's columns may have any name, even an operator's own or the same twice."""
    seen: set[str] = set()
    names = []
    for i, c in enumerate(df.columns):
        names.append(c if c in used and c not in seen else f"_user_{i}")
        seen.add(c)
    return df.toDF(*names)


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def slices(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """``df`` with ``_slice``: consecutive ranges of ``order``, near equal in rows (range bounds are sampled, all rows are
    kept). Put something that tells equal keys apart last in ``order``, so that no hot key fills a slice. Written once,
    since a second evaluation might draw other bounds."""
    spark = df.sparkSession
    return stash(df.repartitionByRange(partitions(spark), *order).withColumn("_slice", F.spark_partition_id()), name)


def running(cut: DataFrame, order: list[Column], sums: dict[str, Column], within: list[str] = ()) -> DataFrame:
    """Adds to the result of ``slices`` for each name the sum of its (long) expression over all rows before this one, in the
    whole order or, with ``within`` (leading columns of ``order``), since that group began. Two levels: inside a slice by a
    window, between slices from one total for each slice and group."""
    within = list(within)
    by = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in within] + [F.col(c).isNull() for c in within]
    keyed = cut.select("*", *[b.alias(f"_g{i}") for i, b in enumerate(by)]) if within else cut
    group = [f"_g{i}" for i in range(len(by))] if within else []
    total = keyed.groupBy(*group, "_slice").agg(*[F.sum(e).alias(f"_t_{n}") for n, e in sums.items()])
    before = Window.partitionBy(*group).orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    base = total.select(*group, "_slice", *[F.coalesce(F.sum(f"_t_{n}").over(before), F.lit(0)).alias(f"_b_{n}") for n in sums])
    inside = Window.partitionBy(*group, "_slice").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    seen = keyed.select("*", *[F.coalesce(F.sum(e).over(inside), F.lit(0)).alias(f"_i_{n}") for n, e in sums.items()])
    joined = seen.join(base, [*group, "_slice"])
    return joined.select(*cut.columns, *[(F.col(f"_i_{n}") + F.col(f"_b_{n}")).cast("long").alias(n) for n in sums])


def crc32_utf8(text: Column) -> Column:
    return F.crc32(F.coalesce(text, F.lit("")).cast("binary"))
