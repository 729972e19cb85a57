"""Small helpers the corpus operators share."""

from __future__ import annotations

import gc
import sys
import tempfile
import uuid

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of every contract: space and TAB..CR.
SPACES = " \t\n\x0b\x0c\r"
#: A word is a run of anything else (Java and RE2 syntax alike).
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ship(module: str) -> None:
    """Send the module's functions to executors by value: they need no copy of this library."""
    cloudpickle.register_pickle_by_value(sys.modules[module])


def let(value: Column, body) -> Column:
    """Bind ``value`` once and use it many times inside ``body``.

    A one-element ``transform`` keeps the optimizer from copying an expensive
    expression into every place (or every lambda call) that mentions it.
    """
    return F.get(F.transform(F.array(value), body), F.lit(0))


def text_of(name: str = "text") -> Column:
    """The text column; null counts as empty."""
    return F.coalesce(F.col(name), F.lit(""))


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z and nothing else."""
    return F.translate(text, UPPER, LOWER)


def words_of(text: Column, pattern: str = WORD) -> Column:
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder that the session names; one of our own only where none is set.

    On a local master an unset folder becomes a temporary one; elsewhere it goes
    beside the warehouse, which every executor can reach.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found
    context = spark.sparkContext
    known = context._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    if context.master.startswith("local[") or context.master == "local":
        where = tempfile.mkdtemp(prefix="pcgrid-checkpoint-")
    else:
        where = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
    context.setCheckpointDir(where)
    return where


def packed(docs: DataFrame, *needed: str) -> tuple[DataFrame, str]:
    """Whole rows in one struct column beside the needed ones, and that column's name: no other column can clash with an operator's own names."""
    name = "_whole"
    while name in docs.columns:
        name += "_"
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(name), *needed), name


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder and go on from the files."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


#: Paths that :func:`stored` has written in this process, for :func:`forget`.
_STORED: list[str] = []


def stored(df: DataFrame) -> DataFrame:
    """As :func:`cut`, as Parquet: for tables that hold texts or are read by column, and for results that stand by themselves."""
    path = f"{ensure_checkpoint_dir(df.sparkSession).rstrip('/')}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _STORED.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Scratch:
    """Parquet tables of one run in the shared folder, deleted together once the run's result stands by itself."""

    def __init__(self, spark: SparkSession):
        self.spark, self.path, self.made = spark, f"{ensure_checkpoint_dir(spark).rstrip('/')}/scratch-{uuid.uuid4().hex}", 0

    def put(self, df: DataFrame) -> DataFrame:
        self.made += 1
        path = f"{self.path}/{self.made}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def settle(self) -> None:
        """Let the driver notice which finished plans nobody holds any more: Spark then drops their shuffle files, which would else stay until some later collection."""
        gc.collect()
        self.spark._jvm.System.gc()

    def drop(self, since: int) -> None:
        """Delete the tables made after a count of them: nobody reads those again."""
        for k in range(since + 1, self.made + 1):
            delete(self.spark, f"{self.path}/{k}")

    def clear(self) -> None:
        delete(self.spark, self.path)


def stored_so_far() -> int:
    return len(_STORED)


def forget(spark: SparkSession, since: int) -> None:
    """Delete all tables stored since a count of them but the last, for whoever has stored a result that needs no other."""
    for path in _STORED[since:-1]:
        delete(spark, path)
    del _STORED[since:-1]


def delete(spark: SparkSession, path: str) -> None:
    """Remove a folder wherever Spark has written it."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def join_hot(big: DataFrame, small: DataFrame, on: list[str], copies: str, most: int = 1_000) -> DataFrame:
    """Inner join on keys of which a few may hold a third of ``big``, a written table that is read twice.

    ``small`` has one row a key, with the number of rows that ``big`` has under it in ``copies``. Keys with
    more than a ``most``-th of all rows are fewer than ``most`` and are broadcast; the others are joined by
    a shuffle, in which no key is large. ``copies`` is not kept.
    """
    total = small.agg(F.sum(copies)).first()[0] or 0
    hot = F.broadcast(small.where(F.col(copies) > total // most))
    rest = big.join(hot.select(*on), on, "left_anti").join(small.where(F.col(copies) <= total // most).drop(copies), on)
    return big.join(hot.drop(copies), on).unionByName(rest)


def join_checked(big: DataFrame, small: DataFrame, on: str, most_rows: int = 100_000, salts: int = 32, how: str = "left") -> DataFrame:
    """Join on a key that may hold a third of ``big``.

    ``small`` is counted first: up to ``most_rows`` rows it is broadcast; beyond
    that both sides are salted, so that one key spreads over ``salts`` tasks. The
    salt is a hash of the row, so a task that runs again deals its rows alike.
    """
    if small.limit(most_rows + 1).count() <= most_rows:
        return big.join(F.broadcast(small), on, how)
    salted = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    spread = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return salted.join(spread, [on, "_salt"], how).drop("_salt")
