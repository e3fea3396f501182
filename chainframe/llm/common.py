"""Small helpers shared by the corpus operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: a word is a run of characters other than these six ASCII blanks.
WORD_GAP = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and every executor see.

    The cluster names it in ``spark.checkpoint.dir``.  Only on a single machine (master ``local``), where that is unset, a folder of our
    own is set; on a cluster a missing folder is an error, as a folder of one machine would not be seen by the others.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="chainframe-")
        spark.sparkContext.setCheckpointDir(named)
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, removed when the driver's JVM ends."""
    path = f"{shared_dir(spark)}/chainframe-{uuid.uuid4().hex}/{name}"
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path).getParent()
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    return path


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: computed once, and not again when an executor is lost."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` evaluated once, however often ``body`` uses it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def fresh(df: DataFrame, name: str) -> str:
    """``name``, made longer until no column of ``df`` is called so."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def starts(lengths: Column, block: int = 64) -> Column:
    """Where each of the pieces of these lengths starts: sums of the lengths before, by blocks, so that long arrays stay cheap."""
    total = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x)
    before = lambda a: F.transform(a, lambda _, i: total(F.slice(a, F.lit(1), i)))

    def summed(parts):
        return let(before(F.transform(parts, total)), lambda at: F.flatten(F.transform(parts, lambda p, b: F.transform(before(p), lambda x: x + F.get(at, b)))))

    return let(blocks_of(lengths, block), summed)


def blocks_of(a: Column, block: int = 64) -> Column:
    """An array cut in arrays of ``block`` elements."""
    none = F.filter(F.array(a), lambda _: F.lit(False))
    return F.when(F.size(a) > 0, F.transform(F.sequence(F.lit(0), F.floor((F.size(a) - 1) / block).cast("int")), lambda b: F.slice(a, b * block + 1, F.lit(block)))).otherwise(none)


#: Keys beyond this share of a table's rows (one in so many) are split by ``even_join``; so there are at most as many of them.
HEAVY_KEYS = 5000


def even_join(many: DataFrame, few: DataFrame, key: list[str], n_rows: int, spread: Column, least: int = 64) -> DataFrame:
    """Inner join of ``many`` with ``few`` (one row for each key) on ``key``, where a key may have any share of the rows of ``many``.

    Keys with more than ``n_rows / HEAVY_KEYS`` rows (and more than ``least``) are dealt in parts by the hash of ``spread``, and their row
    of ``few`` is repeated for each part.  There are at most HEAVY_KEYS such keys, so their table may be broadcast.
    """
    limit = max(least, n_rows // HEAVY_KEYS)
    heavy = many.groupBy(*key).agg(F.count(F.lit(1)).alias("rows_of_key")).where(F.col("rows_of_key") > limit).select(*key, F.ceil(F.col("rows_of_key") / limit).cast("int").alias("parts_of_key"))
    # any one key, in one part: so the table is not empty, and the plan is the same whether there are such keys or not
    any_key = many.select(*key).dropna(how="any").limit(1).withColumn("parts_of_key", F.lit(1))
    heavy = heavy.union(any_key).groupBy(*key).agg(F.max("parts_of_key").alias("parts_of_key"))
    heavy = F.broadcast(written(heavy, "heavy_keys"))  # HEAVY_KEYS rows and one at most
    parts = F.coalesce("parts_of_key", F.lit(1))
    left = many.join(heavy, key, "left").withColumn("part_of_key", F.pmod(F.xxhash64(spread), parts).cast("int")).drop("parts_of_key")
    right = few.join(heavy, key, "left").withColumn("part_of_key", F.explode(F.sequence(F.lit(0), parts - 1))).drop("parts_of_key")
    return left.join(right, [*key, "part_of_key"]).drop("part_of_key")


#: Rows of a key that ``parted_join`` leaves together.
PART_ROWS = 256


def parted_join(many: DataFrame, few: DataFrame, key: list[str], size: str, spread: Column) -> DataFrame:
    """Inner join of ``many`` with ``few`` (one row for each key) on ``key``, where a key may have any share of the rows of ``many``.

    Both have the column ``size``, equal for all rows of a key: how many rows ``many`` has of it at most.  A key is dealt in parts of about
    PART_ROWS rows by the hash of ``spread``.  Unlike ``even_join`` that takes no table of heavy keys, so one plan less for the driver.
    """
    parts = F.ceil(F.greatest(F.col(size), F.lit(1)) / PART_ROWS).cast("int")
    left = many.withColumn("part_of_key", F.pmod(F.xxhash64(spread), parts).cast("int"))
    right = few.withColumn("part_of_key", F.explode(F.sequence(F.lit(0), parts - 1))).drop(size)
    return left.join(right, [*key, "part_of_key"]).drop("part_of_key")


def words(text: Column) -> Column:
    """Array of the words of ``text``; a null text has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), WORD_GAP), lambda w: w != "")


def n_words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")
