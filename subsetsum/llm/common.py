"""What the operators share: tables, checkpoints, word expressions and the id filter."""

from __future__ import annotations

import tempfile
import time
import uuid
import zipfile
from collections.abc import Sequence
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space (space, tab to carriage return) ends a word.
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def documents(spark: SparkSession, sf_dir: str, name: str = "documents") -> DataFrame:
    """One of the given tables, by any path that Spark reads."""
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Give the Python workers this package, once a session, wherever the driver found it."""
    context = spark.sparkContext
    if getattr(context, "_subsetsum_shipped", False):
        return
    root = Path(__file__).resolve().parents[1]
    target = Path(tempfile.mkdtemp(prefix="subsetsum")) / "subsetsum_package.zip"
    with zipfile.ZipFile(target, "w") as out:
        for source in sorted(root.rglob("*.py")):
            out.write(source, str(source.relative_to(root.parent)))
    context.addPyFile(str(target))
    context._subsetsum_shipped = True


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder the cluster names; one of our own only in local mode (tests), where one machine is all there is."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="subsetsum_checkpoints"))
    return context.getCheckpointDir()


def folder(spark: SparkSession, kind: str) -> str:
    """A new folder in the shared one, which :func:`forget` deletes."""
    target = f"{ensure_checkpoint_dir(spark)}/{kind}_{uuid.uuid4().hex}"
    context = spark.sparkContext
    context._subsetsum_tables = [*getattr(context, "_subsetsum_tables", []), target]
    return target


def sweep(spark: SparkSession, seconds: float = 3.0) -> None:
    """Let Spark delete shuffle files that no plan refers to any more; it does so when the driver collects garbage.

    A query of many written steps would else keep the files of all of them on the executors' disks.
    """
    context = spark.sparkContext
    now = time.monotonic()
    if now - getattr(context, "_subsetsum_swept", 0.0) >= seconds:
        context._subsetsum_swept = now
        spark._jvm.System.gc()


def delete(spark: SparkSession, target: str) -> None:
    """Delete a folder of the shared one."""
    path = spark._jvm.org.apache.hadoop.fs.Path(target)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def cut(df: DataFrame) -> DataFrame:
    """Compute now, write the rows in the reliable shared folder, and go on from the files.

    A written table survives lost executors, forgets the lineage and can be read column by column.
    """
    target = folder(df.sparkSession, "cut")
    df.write.parquet(target)
    sweep(df.sparkSession)
    return df.sparkSession.read.schema(df.schema).parquet(target)


def cut_by(df: DataFrame, column: str) -> DataFrame:
    """As :func:`cut`, in buckets of ``column``: what groups by it later reads the files without a shuffle."""
    spark = df.sparkSession
    target = folder(spark, "cut")
    name = target.rsplit("/", 1)[-1]
    df.write.bucketBy(int(spark.conf.get("spark.sql.shuffle.partitions")), column).option("path", target).saveAsTable(name)
    return spark.table(name)


def forget(spark: SparkSession) -> int:
    """Delete the tables and folders that the operators wrote in this session, once no result is read from them any more."""
    context = spark.sparkContext
    tables = getattr(context, "_subsetsum_tables", [])
    for target in tables:
        spark.sql(f"DROP TABLE IF EXISTS `{target.rsplit('/', 1)[-1]}`")
        delete(spark, target)
    context._subsetsum_tables = []
    return len(tables)


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only, so that every engine agrees."""
    return F.translate(text, UPPER, LOWER)


def words(text: Column) -> Column:
    """Maximal runs without ASCII white space; null text has none."""
    return F.coalesce(F.regexp_extract_all(text, F.lit(WORD), F.lit(0)), F.array().cast("array<string>"))


#: Bits of the id filter: one megabyte in each task, whatever the data.
FILTER_BITS = 1 << 23
_BUCKET = 1 << 15  # bits of one of Spark's bitmaps


def _slot(column: Column, bits: int) -> tuple[Column, Column]:
    slot = F.pmod(F.xxhash64(F.lit(17), column), F.lit(bits))
    return F.floor(slot / _BUCKET).cast("int"), (slot % _BUCKET).cast("int")


def id_filter(ids: DataFrame, key: str, bits: int = FILTER_BITS) -> DataFrame:
    """A fixed-size bitmap of the keys' hashes, as at most 256 rows of 4 KB, for :func:`maybe_held`.

    It never grows with the data.  It lets every held key pass and, as it fills, more of the others;
    it only saves shuffled bytes, so an exact join must follow.
    """
    bucket, bit = _slot(F.col(key), bits)
    rows = ids.select(bucket.alias("__bucket"), bit.cast("long").alias("bit"))
    return rows.groupBy("__bucket").agg(F.call_function("bitmap_construct_agg", "bit").alias("__bits"))


def maybe_held(df: DataFrame, key: str, held: DataFrame, keep: bool = True, bits: int = FILTER_BITS) -> DataFrame:
    """The rows whose key may be in the filter (or, with ``keep=False``, those whose key surely is not)."""
    bucket, bit = _slot(F.col(key), bits)
    # the bitmap as words of 64 bits, made once for each of its few rows; a word's first byte holds its lowest bits
    word = F.transform(F.sequence(F.lit(1), F.lit(_BUCKET // 8), F.lit(8)), lambda k: F.conv(F.hex(F.substring(F.col("__bits"), k, F.lit(8))), 16, -10).cast("bigint"))
    held = held.select("__bucket", word.alias("__words"))
    hit = (bucket == F.col("__bucket")) & (F.getbit(F.get(F.col("__words"), F.shiftright(bit, 6)), bit.bitwiseXOR(F.lit(56)).bitwiseAND(F.lit(63))) == 1)
    return df.join(F.broadcast(held), hit, "left_semi" if keep else "left_anti")


#: Rows of one key that may meet in a task; keys beyond it are dealt over :data:`SALTS` tasks.
HOT_ROWS, SALTS = 1000, 64


def spread_join(rows: DataFrame, named: DataFrame, key: str, by: str, pairs: DataFrame | None = None, heavy: str | None = None, also: Sequence[str] = (), wide: bool = False) -> DataFrame:
    """``rows`` joined with ``named`` on ``key`` (and ``also``), the rows of hot keys dealt by ``by``.

    ``heavy`` names a column of ``named`` that counts a key's rows; else ``pairs`` are counted.  Rows that
    the fixed-size filter of hot keys lets pass meet a copy of their partner for each salt; the others,
    which surely are not hot, join plainly.  ``wide`` says that rows of ``named`` are long: Spark does not
    see that they are copied and would send all copies through the driver, so they are not broadcast.
    """
    counted = named.select(key, F.col(heavy).alias("__n")) if heavy else pairs.groupBy(key).agg(F.count(F.lit(1)).alias("__n"))
    hot = counted.where(F.col("__n") > HOT_ROWS).select(key)
    if hot.isEmpty():
        return rows.join(named, [key, *also])
    held = cut(id_filter(hot, key))
    plain = maybe_held(rows, key, held, keep=False).join(maybe_held(named, key, held, keep=False), [key, *also])
    dealt = maybe_held(rows, key, held).withColumn("__salt", F.pmod(F.xxhash64(F.lit(3), by), F.lit(SALTS)).cast("int"))
    copies = maybe_held(named, key, held).withColumn("__salt", F.explode(F.array(*[F.lit(k) for k in range(SALTS)])))
    return plain.unionByName(dealt.join(copies.hint("merge") if wide else copies, [key, "__salt", *also]).drop("__salt"))
