"""Composite key orders, and their sorted datasets on disk.

A layout is written as two datasets (lower and upper bound as ``bound``; competing methods
have one), range-partitioned on the whole key so that a node with many spans is spread over
files, and sorted within files. Beside the data stand its manifest (a row a file: rows, least
and greatest key) and, for curves, how coordinates were coded. A search prunes files by the
manifest before Spark lists or opens one; footers then prune row groups.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.codecs import MAX_BITS, ValueCodec
from ..functions.curves import curve_key

#: Entries of one modelled disk page, of a file of a dataset, and of a range of an order that is sorted only.
PAGE_ENTRIES, FILE_ENTRIES, BIN_ENTRIES = 256, 4_000_000, 1_000_000
#: Sampled keys a range, for its boundaries.
BIN_SAMPLE = 64


@dataclass(frozen=True)
class Layout:
    """``order``: key parts in order; ``curve`` merges ``merged`` into the part ``key``.

    Coordinates of a curve have ``bits``; ``codec`` codes values, ``bound_shift`` cuts nodes and
    bounds. Both never decrease, and hold what lies outside at their ends.
    """

    name: str
    order: tuple[str, ...]
    merged: tuple[str, str] | None = None
    curve: str | None = None
    bits: int = MAX_BITS
    codec: ValueCodec = ValueCodec()
    bound_shift: int = 0
    trees: tuple[str, ...] = ("lo", "hi")

    @property
    def places(self) -> ValueCodec:
        """How nodes and bounds are coded."""
        return ValueCodec(0, self.bound_shift, (1 << self.bits) - 1)

    def keyed(self, entries: DataFrame) -> DataFrame:
        if self.merged is None:
            return entries
        x, y = (self.codec.encode(F.col(c)) if c == "value" else self.places.encode(F.col(c)) for c in self.merged)
        return entries.withColumn("key", curve_key(x, y, self.bits, self.curve or "z"))

    def fitted(self, rel: DataFrame, height: int) -> Layout:
        """The layout with as many bits as the domain and the values need, up to MAX_BITS; wider ones lose low bits."""
        if self.merged is None:
            return self
        least, most = rel.agg(F.min("value"), F.max("value")).first()
        low = min(0, least or 0)
        if int((most or 0) - low).bit_length() > MAX_BITS:
            low = least
        wide = int((most or 0) - low).bit_length()
        bits = max(1, min(MAX_BITS, max(height, wide)))
        return replace(self, bits=bits, codec=ValueCodec(low, max(0, wide - bits), (1 << bits) - 1), bound_shift=max(0, height - bits))

    def to_json(self) -> str:
        return json.dumps({"bits": self.bits, "low": self.codec.low, "shift": self.codec.shift, "top": self.codec.top, "bound_shift": self.bound_shift})

    def coded(self, text: str) -> Layout:
        c = json.loads(text)
        return replace(self, bits=c["bits"], codec=ValueCodec(c["low"], c["shift"], c["top"]), bound_shift=c["bound_shift"])


VNB = Layout("vnb", ("value", "node", "bound"))
NVB = Layout("nvb", ("node", "value", "bound"))
NBV = Layout("nbv", ("node", "bound", "value"))
N_VB_Z = Layout("n_vb_z", ("node", "key"), ("value", "bound"), "z")
N_VB_H = Layout("n_vb_h", ("node", "key"), ("value", "bound"), "h")
NV_B_Z = Layout("nv_b_z", ("key", "bound"), ("node", "value"), "z")
NV_B_H = Layout("nv_b_h", ("key", "bound"), ("node", "value"), "h")
NB = Layout("nb", ("node", "bound"))
LAYOUTS = {x.name: x for x in (VNB, NVB, NBV, N_VB_Z, N_VB_H, NV_B_Z, NV_B_H)}
#: Orders of the competing methods, over entries with both bounds.
BOTH = ("both",)
C_LUV = Layout("c_luv", ("lo", "hi", "value"), trees=BOTH)
C_VLU = Layout("c_vlu", ("value", "lo", "hi"), trees=BOTH)
BY_VALUE = Layout("by_value", ("value",), trees=BOTH)
BY_ID = Layout("by_id", ("id",), trees=BOTH)
KNOWN = LAYOUTS | {x.name: x for x in (NB, C_LUV, C_VLU, BY_VALUE, BY_ID)}


def entries(rel: DataFrame, tree: str) -> DataFrame:
    """Index entries: id, value, node, other (the bound that is not in the key), bound; or id, value, lo, hi, node.

    Invalid spans qualify for nothing and are left out. Open ends that have a reserved
    (negative) node stand in the lower-bound dataset.
    """
    valid = "lo IS NOT NULL AND hi IS NOT NULL AND lo <= hi"
    if tree == "both":
        return rel.filter(valid).select("id", "value", "lo", "hi", "node")
    kept = rel.filter(f"({valid}) OR (node < 0 AND lo IS NOT NULL)" if tree == "lo" else valid)
    return kept.select("id", "value", "node", F.col("hi" if tree == "lo" else "lo").alias("other"), F.col(tree).alias("bound"))


def rejects(rel: DataFrame) -> DataFrame:
    """Rows that cannot be registered, with the reason."""
    reason = F.when(F.col("lo").isNull(), "no lower bound").when((F.col("hi_kind") == "fixed") & F.col("hi").isNull(), "no upper bound").when(F.col("hi") < F.col("lo"), "ends before it starts").when(F.col("value").isNull(), "no value")
    return rel.withColumn("reason", reason).filter("reason IS NOT NULL")


def files_for(spark: SparkSession, rows: int) -> int:
    """Files for so many rows: at least as many as the session's shuffle partitions, more for large relations."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // FILE_ENTRIES))


def file_count(rel: DataFrame) -> int:
    return files_for(rel.sparkSession, rel.count())


def write_sorted(frame: DataFrame, order: tuple[str, ...], path: str, files: int) -> str:
    """A dataset sorted by ``order`` and id, with its manifest in ``path``-manifest."""
    keys = [*order, *(["id"] if "id" not in order else [])]
    frame.repartitionByRange(files, *keys).sortWithinPartitions(*keys).write.mode("overwrite").parquet(path)
    spark = frame.sparkSession
    manifest_of(spark, path, order).coalesce(1).write.mode("overwrite").parquet(f"{path}-manifest")
    return path


def write_layout(rel: DataFrame, layout: Layout, path: str, partitions: int | None = None, height: int | None = None) -> dict[str, str]:
    """Write the datasets of a layout, its manifests and its coding; returns the paths of the datasets."""
    n = partitions or file_count(rel)
    made = layout.fitted(rel, height) if height is not None else layout
    out = {}
    for tree in layout.trees:
        out[tree] = write_sorted(made.keyed(entries(rel, tree)), layout.order, f"{path}/{layout.name}/{tree}", n)
    rel.sparkSession.createDataFrame([(made.to_json(),)], "coding string").coalesce(1).write.mode("overwrite").parquet(f"{path}/{layout.name}/coding")
    return out


def manifest_of(spark: SparkSession, path: str, order: tuple[str, ...]) -> DataFrame:
    """A row a file: file, n_rows, least and greatest composite key."""
    rows = spark.read.parquet(path).select(F.col("_metadata.file_name").alias("file"), F.struct(*[F.col(c) for c in order]).alias("k"))
    return rows.groupBy("file").agg(F.count(F.lit(1)).alias("n_rows"), F.min("k").alias("min_key"), F.max("k").alias("max_key"))


def manifest(spark: SparkSession, path: str, layout: Layout) -> DataFrame:
    """The manifest that was stored when the dataset was written."""
    return spark.read.parquet(f"{path}-manifest")


def _meets(lead: Column, last: Column, ranges: list[tuple]) -> Column:
    c = F.lit(False)
    for a, b in ranges:
        c = c | ((F.lit(True) if b is None else lead <= b) & (F.lit(True) if a is None else last >= a))
    return c


def prune(files: DataFrame, lead: str, ranges: list[tuple]) -> list[str]:
    """Files whose leading key part meets one of the ranges (None: open)."""
    return [r.file for r in files.filter(_meets(F.col(f"min_key.{lead}"), F.col(f"max_key.{lead}"), ranges)).select("file").collect()]


class Stored:
    """A written dataset: its manifest is read once, with a row a file."""

    def __init__(self, spark: SparkSession, path: str, order: tuple[str, ...]):
        self.spark, self.path = spark, path
        self.frame = spark.read.parquet(path)
        lead = order[0]
        self.files = [(r.file, r.n, r.a, r.b) for r in spark.read.parquet(f"{path}-manifest").select("file", F.col("n_rows").alias("n"), F.col(f"min_key.{lead}").alias("a"), F.col(f"max_key.{lead}").alias("b")).collect()]

    def _kept(self, ranges: list[tuple]) -> list[tuple]:
        meets = lambda lo, hi: hi is not None and any((b is None or lo is None or lo <= b) and (a is None or hi >= a) for a, b in ranges)
        return [f for f in self.files if meets(f[2], f[3])]

    def rows(self, ranges: list[tuple]) -> int:
        """Rows of the files that the ranges reach."""
        return sum(f[1] for f in self._kept(ranges))

    def narrowed(self, ranges: list[tuple]) -> DataFrame:
        """The dataset, read from those files only."""
        kept = self._kept(ranges)
        if len(kept) == len(self.files):
            return self.frame
        if not kept:
            return self.spark.createDataFrame([], self.frame.schema)
        return self.spark.read.schema(self.frame.schema).parquet(*[f"{self.path}/{f[0]}" for f in kept])


def positions(keyed: DataFrame, order: list[str], files: int | None = None, columns: list[str] | None = None) -> DataFrame:
    """Adds ``pos``: the place in the total order, without one task for all rows. ``columns``: those that are kept.

    Rows are range-partitioned and sorted; row counts of partitions (a row each) give the
    offsets. Files hold consecutive places in order. ``discard`` deletes them.
    """
    from ..plans.shared import stored

    placed = keyed.repartitionByRange(files or file_count(keyed), *order).sortWithinPartitions(*order).withColumn("_m", F.monotonically_increasing_id())
    table = stored(placed.select(*(columns or keyed.columns), F.shiftrightunsigned("_m", 33).alias("_p"), F.col("_m").bitwiseAND(F.lit((1 << 33) - 1)).alias("_r")))
    sizes = table.groupBy("_p").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select("_p", (F.sum("n").over(Window.orderBy("_p")) - F.col("n")).alias("_b"))
    out = table.join(F.broadcast(before), "_p").withColumn("pos", F.col("_b") + F.col("_r")).drop("_p", "_r", "_b")
    out.stored_at = table.stored_at
    return out


def boundaries(sampled: DataFrame, order: list[str], bins: int) -> list[tuple]:
    """Keys that cut an order into about ``bins`` equal ranges, from a sample. They are no result: rows of ranges are counted."""
    keys = sorted(tuple(r) for r in sampled.select(*order).collect()) if bins > 1 else []
    return sorted({keys[len(keys) * i // bins] for i in range(1, bins)}) if keys else []


def _before(order: list[str], key: tuple) -> Column:
    """Whether a row stands before a key."""
    found = F.lit(False)
    for name, at in reversed(list(zip(order, key, strict=True))):
        c, x = F.col(name), F.lit(at)
        found = (c < x) | ((c == x) & found)
    return found


def bin_of(order: list[str], cuts: list[tuple], first: int = 0) -> Column:
    """The number of the range that a row is in, by halving."""
    if not cuts:
        return F.lit(first)
    mid = len(cuts) // 2
    return F.when(_before(order, cuts[mid]), bin_of(order, cuts[:mid], first)).otherwise(bin_of(order, cuts[mid + 1 :], first + mid + 1))


def ranges_in_order(frame: DataFrame, sampled: DataFrame, order: list[str], n: int, columns: list[str]) -> tuple[DataFrame, list[int]]:
    """``frame`` (no nulls) shuffled into ranges of an order, a range a partition and sorted, and the places at which they start.

    Columns: ``bin``, the number of the range, and ``columns``. Rows of ranges are counted first, so
    places are known while rows are read from the shuffle and no dataset is written.
    """
    cuts = boundaries(sampled, order, -(-n // BIN_ENTRIES))
    numbered = frame.withColumn("bin", bin_of(order, cuts))
    counts = dict(numbered.groupBy("bin").agg(F.count(F.lit(1)).alias("n")).collect()) if cuts else {0: n}
    starts = [0]
    for k in range(len(cuts)):
        starts.append(starts[-1] + counts.get(k, 0))
    kept = list(dict.fromkeys(["bin", *order, *columns]))
    return numbered.select(*kept).repartitionById(len(cuts) + 1, F.col("bin")).sortWithinPartitions("bin", *order).select("bin", *columns), starts
