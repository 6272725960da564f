"""Helpers shared by the training-data operators."""

from __future__ import annotations

import gc
import tempfile
import uuid
from bisect import bisect_left
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, the separators of the plain word pattern.
SPACES = " \t\n\x0b\f\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``. In local mode a temporary folder will do; a cluster must name one."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not (sc.master == "local" or sc.master.startswith("local[")):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="spanvalue-"))
    return sc.getCheckpointDir()


class Covered:
    """The union of spans, asked whether a further span meets it."""

    def __init__(self, spans: Iterable[tuple]):
        self.starts: list[int] = []
        self.ends: list[int] = []
        for a, b, *_ in sorted(spans):
            if self.ends and a <= self.ends[-1]:
                self.ends[-1] = max(b, self.ends[-1])
            else:
                self.starts.append(a)
                self.ends.append(b)

    def meets(self, a: int, b: int) -> bool:
        k = bisect_left(self.starts, b) - 1  # the last one that starts before b
        return k >= 0 and self.ends[k] > a


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared checkpoint folder and drop its lineage.

    Meant for narrow rows: Spark's own cleaner removes the files once no plan needs them.
    """
    shared_folder(df.sparkSession)
    return df.checkpoint()


#: Keys that hold more than one in so many rows: there are at most so many of them.
HOT = 1000


def spread_join(many: DataFrame, one: DataFrame, keys: list[str], total: int) -> DataFrame:
    """``many`` with the columns of ``one``, which has a row a key and in ``copies`` the rows that ``many`` has of it.

    Keys with over a thousandth of all ``total`` rows are a thousand at most, so they are
    broadcast; only rows of the others are shuffled by key. No key can fill a task.
    """
    hot = one.filter(F.col("copies") * HOT > total).withColumn("copies", F.lit(True))
    cold = one.filter(F.col("copies") * HOT <= total).drop("copies")
    met = many.join(F.broadcast(hot), keys, "left")
    names = [*many.columns, *(c for c in one.columns if c not in keys and c != "copies")]
    return met.filter("copies").select(*names).unionByName(met.filter("copies IS NULL").select(*many.columns).join(cold, keys).select(*names))


def store(df: DataFrame) -> DataFrame:
    """Materialise ``df`` as compressed Parquet in the shared folder; for wide rows, whose columns are read apart. ``free`` deletes it."""
    path = f"{shared_folder(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def remove(spark: SparkSession, path: str) -> None:
    """Delete a table in the shared folder that nothing reads any more."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def free(*stored: DataFrame) -> None:
    """Delete what ``store`` has written, and let Spark's cleaner remove shuffle files that no plan needs any more."""
    for df in stored:
        remove(df.sparkSession, df.stored_at)
        gc.collect()
        df.sparkSession._jvm.System.gc()  # the cleaner follows the driver's collector


def fresh(taken: Iterable[str], name: str) -> str:
    """``name``, with underscores until no column is called so (Spark compares names without case)."""
    known = {c.lower() for c in taken}
    while name.lower() in known:
        name += "_"
    return name


def text_of(column: str = "text") -> Column:
    """The text, with null as the empty text."""
    return F.coalesce(F.col(column), F.lit(""))


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only; every other letter stays as it is."""
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def spaced_words(c: Column) -> Column:
    """Words between ASCII white space, as an array; empty for a blank text."""
    for space in SPACES[1:]:
        c = F.replace(c, F.lit(space), F.lit(" "))
    return F.array_remove(F.split(c, " "), "")
