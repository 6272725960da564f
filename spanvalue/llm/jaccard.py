"""N-gram Jaccard join by rare-first prefix filtering.

1. One pass counts shingles in a sketch of fixed width (2**20 cells). The order (cell count,
   hash) is global and rare-first; any global order keeps prefix filtering exact.
2. One pass turns every document into the size of its shingle set, a 128-bit digest, the
   prefix (a set of n can only reach the threshold with one that shares one of its first
   n - ceil(t n) + 1 shingles) and a 64-cell histogram for the suffix filter.
3. Documents with one set are one class, whatever their number.
4. Prefix shingles of two or more classes are shared keys. A first round tests every key's best
   connected class with the others of the key, so pairs grow with the rows, not with the square
   of a group. Links found so far are contracted, and only pairs of *different* components that
   pass the length, positional and suffix filters are tested, key by key and in blocks for large
   keys. The links of both rounds span every component.
5. Every link lies inside a component. ``similar_components`` brings the sets of a component
   together, in blocks for large ones, compares all of them there and sends out counts only: a
   pair is never a row. ``keep_one`` needs components only.

Shingle sets are compared as sorted 64-bit hashes in numpy, made from position-keyed sums of
a word's bytes (no choice of bytes cancels out at two positions, as it can in a polynomial);
sets with one 128-bit digest and size are one class. Only texts of candidate pairs are
read again, each goes to each pair's verification once, a much-tested class is salted; for counts
each text of a component of more than one class is read once more.

Classes have numbers of their own, written once; a row is known by its id and the hash of its
text, so ids may be of any type that has an order, may be null and may repeat. A null text,
or one without words, has the empty set and is linked with nothing. Of each component
``keep_one`` keeps one row: the least id (null last), then text hash; copies that repeat it go.
Extra columns travel as one struct, whatever their names; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, free, spread_join, store, text_of

CELLS, CHUNKS, SUFFIX = 1 << 20, 32, 64
#: Bytes of text that are hashed at once; members of a key that are compared in one block, unless that makes more than BLOCKS blocks.
SLICE_BYTES, BLOCK, BLOCKS = 1 << 20, 512, 128
_U = np.uint64
_STEP = 0x9E3779B97F4A7C15


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class _Keys:
    """An odd 64-bit key for every position within a word, as far as needed."""

    known = np.zeros(0, dtype=_U)

    @classmethod
    def upto(cls, n: int) -> np.ndarray:
        if len(cls.known) < n:
            cls.known = mix(np.arange(1, max(n, 1 << 12) + 1, dtype=_U) * _U(_STEP)) | _U(1)
        return cls.known


def shingle_sets(raw: np.ndarray, ends: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of texts laid end to end, and where each text's begin.

    ``raw``: UTF-8 bytes; ``ends``: end of each text. Words are split at ASCII white space and A-Z are lower-cased.
    """
    n_docs = len(ends)
    if len(raw) == 0:
        return np.zeros(0, dtype=_U), np.zeros(n_docs + 1, dtype=np.int64)
    low = np.where((raw >= 65) & (raw <= 90), raw + 32, raw)
    inside = ~((low == 32) | ((low >= 9) & (low <= 13)))
    edge = np.zeros(len(raw) + 1, dtype=bool)
    edge[ends] = True
    edge[0] = True
    before = np.concatenate([[False], inside[:-1]])
    starts = np.flatnonzero(inside & (~before | edge[:-1]))
    after = np.concatenate([inside[1:], [False]])
    stops = np.flatnonzero(inside & (~after | edge[1:])) + 1
    size_of = stops - starts
    place = np.arange(int(size_of.sum())) - np.repeat(np.cumsum(size_of) - size_of, size_of)
    sums = np.concatenate([np.zeros(1, dtype=_U), np.cumsum((low[inside].astype(_U) + _U(1)) * _Keys.upto(int(size_of.max(initial=0)))[place], dtype=_U)])
    upto = np.concatenate([[0], np.cumsum(size_of)])
    words = mix(sums[upto[1:]] - sums[upto[:-1]] + size_of.astype(_U) * _U(0xD6E8FEB86659FD93))
    first = np.searchsorted(starts, np.concatenate([[0], ends]))  # first word of each text
    count = np.diff(first)
    doc = np.repeat(np.arange(n_docs), count)
    hashes, owner = np.zeros(0, dtype=_U), np.zeros(0, dtype=np.int64)
    if len(words) >= size:
        h = np.zeros(len(words) - size + 1, dtype=_U)
        for k in range(size):
            h = mix(h * _U(3) + words[k : len(words) - size + 1 + k] + _U(k))
        whole = doc[: len(h)] == doc[size - 1 :]
        hashes, owner = h[whole], doc[: len(h)][whole]
    short = np.flatnonzero((count > 0) & (count < size))
    if len(short):
        extra = []
        for d in short.tolist():
            h = np.full(1, 0xA5A5A5A5, dtype=_U)
            for w in words[first[d] : first[d + 1]]:
                h = mix(h * _U(5) + w)
            extra.append(h)
        hashes, owner = np.concatenate([hashes, *extra]), np.concatenate([owner, short])
    order = np.lexsort((hashes, owner))
    hashes, owner = hashes[order], owner[order]
    keep = np.ones(len(hashes), dtype=bool)
    keep[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    hashes, owner = hashes[keep], owner[keep]
    return hashes, np.searchsorted(owner, np.arange(n_docs + 1))


def sets_of(texts: pa.Array, size: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, hashes, begins) for slices of an Arrow string array of about SLICE_BYTES."""
    texts = texts.cast(pa.large_string())
    offsets = np.frombuffer(texts.buffers()[1], dtype="<i8")[texts.offset : texts.offset + len(texts) + 1]
    data = np.frombuffer(texts.buffers()[2] or b"", dtype=np.uint8)
    at = 0
    while at < len(texts):
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + SLICE_BYTES, side="right")) - 1)
        to = min(to, len(texts))
        hashes, begins = shingle_sets(data[offsets[at] : offsets[to]], offsets[at + 1 : to + 1] - offsets[at], size)
        yield at, hashes, begins
        at = to


def _cells(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> _U(44)).astype(np.int64)


def rarity(docs: DataFrame, size: int) -> np.ndarray:
    """Documents by sketch cell, over all documents; its width does not depend on them."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(CELLS, dtype=np.int64)
        for b in batches:
            for _, hashes, _ in sets_of(b.column(0), size):
                cells += np.bincount(_cells(hashes), minlength=CELLS)
        parts = [zlib.compress(p.astype("<u4").tobytes(), 1) for p in np.split(cells, CHUNKS)]
        yield pa.RecordBatch.from_arrays([pa.array(range(CHUNKS), pa.int32()), pa.array(parts, pa.binary())], ["chunk", "cells"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            for chunk, cells in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                sums[chunk] = sums.get(chunk, 0) + np.frombuffer(zlib.decompress(cells), "<u4").astype(np.int64)
        for chunk, cells in sums.items():
            packed = zlib.compress(np.minimum(cells, 2**32 - 1).astype("<u4").tobytes(), 1)
            yield pa.RecordBatch.from_arrays([pa.array([chunk], pa.int32()), pa.array([packed], pa.binary())], ["chunk", "cells"])

    counted = docs.select("text").mapInArrow(count, "chunk int, cells binary")
    rows = counted.repartition(CHUNKS, "chunk").mapInArrow(add, "chunk int, cells binary").collect()
    cells = np.zeros(CELLS, dtype="<u4")
    for r in rows:
        part = np.frombuffer(zlib.decompress(r.cells), "<u4")
        cells[r.chunk * len(part) : (r.chunk + 1) * len(part)] = part
    return cells


def _least(n: np.ndarray | int, num: int, den: int):
    """Least overlap or size with num/den of n, rounded up."""
    return -(-n * num // den)


def profiles(docs: DataFrame, cells: np.ndarray, size: int, num: int, den: int) -> DataFrame:
    """id, th, n, digest, prefix, suffix of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(cells)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rare = shared.value
        for b in batches:
            ids, of_text = b.column(0), b.column(1)
            for at, hashes, begins in sets_of(b.column(2), size):
                n = np.diff(begins)
                owner = np.repeat(np.arange(len(n)), n)
                order = np.lexsort((hashes, rare[_cells(hashes)], owner))
                place = np.arange(len(hashes)) - begins[owner]
                front = place < (n - _least(n, num, den) + 1)[owner]
                prefix = hashes[order][front].view(np.int64)
                fronts = np.concatenate([[0], np.cumsum(np.bincount(owner[front], minlength=len(n)))])
                one, two = mix(hashes ^ _U(0x1234567)), mix(hashes * _U(0x2545F4914F6CDD1D) + _U(7))
                sums = [np.concatenate([np.zeros(1, dtype=_U), np.cumsum(x, dtype=_U)]) for x in (one, two)]
                digest = np.stack([s[begins[1:]] - s[begins[:-1]] for s in sums], axis=1).astype("<u8")
                spread = np.bincount(owner * SUFFIX + (hashes & _U(SUFFIX - 1)).astype(np.int64), minlength=len(n) * SUFFIX)
                cellsof = np.minimum(spread, 255).astype(np.uint8).reshape(len(n), SUFFIX)
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(at, len(n)), of_text.slice(at, len(n)), pa.array(n.astype(np.int64)), pa.array([d.tobytes() for d in digest], pa.binary()),
                        pa.ListArray.from_arrays(pa.array(fronts.astype(np.int32)), pa.array(prefix)), pa.array([c.tobytes() for c in cellsof], pa.binary()),
                    ],
                    ["id", "th", "n", "digest", "prefix", "suffix"],
                )

    kind = docs.schema["id"].dataType.simpleString()
    return docs.select("id", "th", "text").mapInArrow(run, f"id {kind}, th long, n long, digest binary, prefix array<long>, suffix binary")


def _far(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray, num: int, den: int) -> np.ndarray:
    """Suffix filter: the histograms differ by more than two sets at the threshold can."""
    need = _least(na + nb, num, num + den)
    return np.abs(a.astype(np.int16) - b.astype(np.int16)).sum(axis=-1) > na + nb - 2 * need


def _histograms(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, SUFFIX)


def _may_overlap(na: Column, pa_: Column, nb: Column, pb: Column, num: int, den: int) -> Column:
    """Length and positional filters for two sets that share the shingle at places pa, pb of their orders."""
    need = F.ceil((na + nb) * num / (num + den))
    return (F.least(na, nb) * den >= F.greatest(na, nb) * num) & (1 + F.least(na - pa_, nb - pb) - 1 >= need)


#: Rows of ids up to which a semi-join broadcasts them; beyond, both sides are shuffled.
MAX_BROADCAST_IDS = 1_000_000


def _stars(shared: DataFrame, suffixes: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs (a, b) of each key's best connected class b with the key's other classes."""
    degree = shared.groupBy("c").agg(F.count(F.lit(1)).alias("degree"))
    ranked = shared.join(degree, "c")
    best = F.max(F.struct("degree", (-F.col("c")).alias("m"), "n", "pos")).alias("x")
    middle = ranked.groupBy("key").agg(best).select("key", (-F.col("x.m")).alias("b"), F.col("x.n").alias("nb"), F.col("x.pos").alias("pb"))
    met = shared.join(middle, "key").filter(F.col("c") != F.col("b"))
    near = met.filter(_may_overlap(F.col("n"), F.col("pos"), F.col("nb"), F.col("pb"), num, den)).select("c", "n", "b", "nb").distinct()
    near = near.join(suffixes, "c").join(suffixes.select(F.col("c").alias("b"), F.col("suffix").alias("sb")), "b")

    def close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            if x.num_rows:
                keep = ~_far(_histograms(x.column(2)), _histograms(x.column(5)), x.column(1).to_numpy(), x.column(4).to_numpy(), num, den)
                yield pa.RecordBatch.from_arrays([x.column(0), x.column(3)], ["a", "b"]).filter(pa.array(keep))

    return near.select("c", "n", "suffix", "b", "nb", "sb").mapInArrow(close, "a long, b long")


def _crossings(shared: DataFrame, suffixes: DataFrame, num: int, den: int) -> DataFrame:
    """Pairs of classes with different labels that share a key and pass all filters. ``shared`` has ``label``."""
    sized = shared.withColumn("blocks", F.least(F.lit(BLOCKS).cast("long"), F.ceil(F.count(F.lit(1)).over(Window.partitionBy("key")) / BLOCK)))
    mixed = shared.groupBy("key").agg(F.min("label").alias("x"), F.max("label").alias("y")).filter("x <> y").select("key")
    own = sized.join(mixed, "key", "left_semi").join(suffixes, "c").withColumn("own", F.pmod(F.xxhash64("c"), "blocks"))
    dealt = own.select("key", "c", "n", "pos", "label", "suffix", "own", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("other"))
    dealt = dealt.select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "c", "n", "pos", "label", "suffix")

    def compare(t: pa.Table, key: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Pairs of rows with equal keys, which stand together: the rows one apart, two apart and so on, all keys at once."""
        own, c, n, pos, label = (t.column(k).to_numpy() for k in ("own", "c", "n", "pos", "label"))
        sig = _histograms(t.column("suffix"))
        first = np.concatenate([[True], (key[1:] != key[:-1]).any(axis=1)])
        edges = np.append(np.flatnonzero(first), len(c))
        last = np.repeat(edges[1:], np.diff(edges))
        crossing = key[:, 1] != key[:, 2]  # two blocks of a large key: only pairs between them
        x, step = np.arange(len(c)), 0
        while len(x := x[x + (step := step + 1) < last[x]]):
            for at in range(0, len(x), 1 << 16):
                p = x[at : at + (1 << 16)]
                q = p + step
                low, high = np.minimum(n[p], n[q]), np.maximum(n[p], n[q])
                ok = (label[p] != label[q]) & (c[p] != c[q]) & (low * den >= high * num) & ~(crossing[p] & (own[p] == own[q]))
                ok &= np.minimum(n[p] - pos[p], n[q] - pos[q]) >= _least(low + high, num, num + den)
                p, q = p[ok], q[ok]
                keep = ~_far(sig[p], sig[q], n[p], n[q], num, den)
                if keep.any():
                    p, q = c[p[keep]], c[q[keep]]
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q))], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            t = pa.Table.from_batches([*held, b])
            key = np.stack([t.column(x).to_numpy() for x in range(3)], axis=1)
            cuts = np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1
            whole = int(cuts[-1]) if len(cuts) else 0  # the last key may go on in the next batch
            if whole:
                yield from compare(t.slice(0, whole), key[:whole])
            held = t.slice(whole).to_batches()
        if held:
            t = pa.Table.from_batches(held)
            yield from compare(t, np.stack([t.column(x).to_numpy() for x in range(3)], axis=1))

    return dealt.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j").mapInArrow(run, "a long, b long").distinct()


def verify(pairs: DataFrame, texts: DataFrame, size: int, num: int, den: int) -> DataFrame:
    """The pairs (a, b) of classes that reach the threshold. ``texts``: c, text. ``pairs`` is stored: it is read more than once."""
    tested = pairs.groupBy("b").agg(F.count(F.lit(1)).alias("copies")).withColumn("salts", F.ceil(F.col("copies") / 512))
    salted = spread_join(pairs, tested, ["b"], pairs.count()).select("a", "b", F.pmod(F.xxhash64("a"), "salts").alias("salt"))
    members = salted.join(texts.withColumnRenamed("c", "a"), "a").select("b", "salt", F.lit(1).alias("role"), "a", "text")
    middles = salted.select("b", "salt").distinct().join(texts.withColumnRenamed("c", "b"), "b").select("b", "salt", F.lit(0).alias("role"), F.col("b").alias("a"), "text")
    met = middles.unionByName(members).repartition("b", "salt").sortWithinPartitions("b", "salt", "role")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, mine = None, np.zeros(0, dtype=_U)
        for batch in batches:
            b, salt, role, a = (batch.column(k).to_numpy() for k in range(4))
            left, right = [], []
            for at, hashes, begins in sets_of(batch.column(4), size):
                for k in range(len(begins) - 1):
                    own, r = hashes[begins[k] : begins[k + 1]], at + k
                    if role[r] == 0:
                        now, mine = (b[r], salt[r]), own.copy()
                    elif now == (b[r], salt[r]) and len(own) and len(mine):
                        spot = np.minimum(np.searchsorted(mine, own), len(mine) - 1)
                        both = int((mine[spot] == own).sum())
                        if den * both >= num * (len(own) + len(mine) - both):
                            left.append(a[r])
                            right.append(b[r])
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], ["a", "b"])

    return met.mapInArrow(run, "a long, b long")


def _known(ids: DataFrame) -> DataFrame:
    """``ids``, broadcast if they are few enough."""
    ids = cut(ids)
    return F.broadcast(ids) if ids.limit(MAX_BROADCAST_IDS + 1).count() <= MAX_BROADCAST_IDS else ids


def _same_row(x: str, y: str) -> Column:
    return F.col(f"{x}.id").eqNullSafe(F.col(f"{y}.id")) & (F.col(f"{x}.th") == F.col(f"{y}.th"))


def _verified(pairs: DataFrame, rows: DataFrame, kinds: DataFrame, size: int, num: int, den: int) -> DataFrame:
    """Links among candidate pairs, which are found once. Only their texts leave the scan, in small Arrow batches."""
    spark, name = pairs.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch"
    found = cut(pairs)
    wanted = _known(kinds.select("c", "id", "th").join(_known(found.select(F.explode(F.array("a", "b")).alias("c")).distinct()), "c", "left_semi"))
    texts = store(rows.alias("r").join(wanted.alias("w"), _same_row("r", "w")).select("c", "text").dropDuplicates(["c"]))
    before = spark.conf.get(name)
    spark.conf.set(name, "128")
    try:
        return cut(verify(found, texts, size, num, den))
    finally:
        spark.conf.set(name, before)
        free(texts)


#: Links up to which one task finds the components; beyond, the links are contracted by joins.
LOCAL_LINKS = 1 << 19


def _components_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """c, label of all links in the batches: least labels over links, then labels of labels, until nothing changes."""
    found = [np.stack([b.column(0).to_numpy(), b.column(1).to_numpy()]) for b in batches if b.num_rows]
    if not found:
        return
    names, ends = np.unique(np.concatenate(found, axis=1), return_inverse=True)
    u, v = ends.reshape(2, -1)
    label, before = np.arange(len(names)), None
    while before is None or (label != before).any():
        before = label.copy()
        least = np.minimum(label[u], label[v])
        for side in (label[u], label[v], u, v):
            np.minimum.at(label, side, least)
        label = label[label]
    yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(names[label])], ["c", "label"])


def components(links: DataFrame, local: int = LOCAL_LINKS) -> DataFrame:
    """c, label: the least class of each linked class's component. Up to ``local`` links in one task, else by alternating star contraction."""
    if links.limit(local + 1).count() <= local:
        return cut(links.select("a", "b").coalesce(1).mapInArrow(_components_of, "c long, label long"))
    edges = cut(links.select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).distinct())
    before = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("m").alias("u"), "v")  # larger neighbours hang below the least
        large = cut(large.filter("u <> v").distinct())
        down = large.groupBy("v").agg(F.min("u").alias("m"))
        small = large.join(down, "v").select(F.col("m").alias("u"), F.col("u").alias("v")).unionByName(down.select(F.col("m").alias("u"), "v"))
        edges = cut(small.filter("u <> v").distinct())
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    flat = edges.groupBy("v").agg(F.min("u").alias("label"))
    return cut(flat.select(F.col("v").alias("c"), "label").unionByName(edges.select(F.col("u").alias("c"), F.col("u").alias("label")).distinct()))


def _prepared(docs: DataFrame, key: str, text: str) -> DataFrame:
    return docs.select(F.col(f"`{key}`").alias("id"), F.xxhash64(text_of(f"`{text}`")).alias("th"), text_of(f"`{text}`").alias("text"))


def classes(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = 3, threshold: tuple[int, int] = (9, 10), contract: bool = True) -> tuple[DataFrame, DataFrame]:
    """(rows: id, th, n, c) and (links between classes: a, b). With ``contract`` the links span every component; without, they are all of them."""
    num, den = threshold
    rows = _prepared(docs, key, text)
    seen = store(profiles(rows, rarity(rows, size), size, num, den))
    filled = seen.filter("n > 0")
    # a null id gives way to others
    least = F.min(F.struct(F.col("id").isNull().alias("none"), "id", "th")).alias("of")
    kinds = filled.groupBy("digest", "n").agg(least, F.any_value("prefix").alias("prefix"), F.any_value("suffix").alias("suffix"), F.count(F.lit(1)).alias("copies"))
    kinds = store(kinds.select(F.monotonically_increasing_id().alias("c"), "of.id", "of.th", "digest", "n", "prefix", "suffix", "copies"))
    numbered = spread_join(filled.select("id", "th", "n", "digest"), kinds.select("digest", "n", "c", "copies"), ["digest", "n"], seen.count())
    empty = seen.filter("n = 0").select("id", "th", "n", F.lit(None).cast("long").alias("c"))
    members = store(numbered.select("id", "th", "n", "c").unionByName(empty))
    free(seen)
    suffixes = kinds.select("c", "suffix")
    place = F.shiftleft("n", 32).bitwiseOR(F.col("pos").cast("long")).alias("place")  # one number: less to shuffle
    entries = kinds.select("c", "n", F.posexplode("prefix").alias("pos", "key")).select("key", "c", place)
    found = entries.withColumn("k", F.count(F.lit(1)).over(Window.partitionBy("key"))).filter("k > 1").drop("k")
    shared = cut(found).select("key", "c", F.shiftright("place", 32).alias("n"), F.col("place").bitwiseAND(F.lit((1 << 32) - 1)).alias("pos"))
    one = _verified(_stars(shared, suffixes, num, den), rows, kinds, size, num, den) if contract else None
    if one is None:
        labelled = shared.withColumn("label", F.col("c"))
    else:
        labels = components(one)
        labelled = shared.join(labels, "c", "left").withColumn("label", F.coalesce("label", "c"))
    two = _verified(_crossings(labelled, suffixes, num, den), rows, kinds, size, num, den)
    links = two if one is None else one.unionByName(two)
    free(kinds)
    return members, links


def _placed(members: DataFrame, links: DataFrame) -> DataFrame:
    """``members`` with ``g``, the number of their component; null for the empty set."""
    return members.join(components(links), "c", "left").withColumn("g", F.coalesce("label", "c"))


def _linked(sets: list[np.ndarray], own: np.ndarray, copies: np.ndarray, crossing: bool, num: int, den: int) -> np.ndarray:
    """For each set the ``copies`` of all others that reach the threshold with it; with ``crossing`` only those of the other block.

    Overlaps come from the places of each shingle, so the work is that of the shingles in common.
    """
    n = np.array([len(s) for s in sets], dtype=np.int64)
    flat, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), n)
    order = np.argsort(flat, kind="stable")
    new = np.concatenate([[True], np.diff(flat[order]) != 0])
    edges, places = np.append(np.flatnonzero(new), len(flat)), owner[order]
    number = np.empty(len(flat), dtype=np.int64)
    number[order] = np.cumsum(new) - 1
    out, at = np.zeros(len(sets), dtype=np.int64), np.concatenate([[0], np.cumsum(n)])
    for x in range(len(sets)):
        mine = number[at[x] : at[x + 1]]
        many = edges[mine + 1] - edges[mine]
        spots = np.repeat(edges[mine] - np.cumsum(many) + many, many) + np.arange(int(many.sum()))
        both = np.bincount(places[spots], minlength=len(sets))
        ok = den * both >= num * (n[x] + n - both)
        ok[x] = False
        out[x] = copies[ok & (own != own[x])].sum() if crossing else copies[ok].sum()
    return out


def link_counts(rows: DataFrame, kinds: DataFrame, labels: DataFrame, size: int, num: int, den: int) -> DataFrame:
    """c, others: the rows of other classes that each class links with. ``kinds``: c, id, th, n, copies; ``labels``: c and its component.

    A component of k classes is compared in blocks of BLOCK classes (fewer of long texts): work k^2 / 2
    in many tasks, of which each holds two blocks and yields a row a class.
    """
    spark, name = rows.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch"
    placed = kinds.join(labels, "c")
    wide = placed.groupBy("label").agg(F.count(F.lit(1)).alias("copies"), F.sum("n").alias("long"))
    blocks = F.greatest(F.ceil(F.col("copies") / BLOCK), F.ceil(F.col("long") / SLICE_BYTES)).cast("long").alias("blocks")
    sized = spread_join(placed.withColumnRenamed("copies", "many"), wide.select("label", "copies", blocks), ["label"], placed.count())
    sized = sized.withColumn("own", F.pmod(F.xxhash64("c"), "blocks"))
    wanted = _known(sized.select("label", "blocks", "own", "c", "id", "th", "many"))
    texts = rows.alias("r").join(wanted.alias("w"), _same_row("r", "w")).select("label", "blocks", "own", "c", "many", "text").dropDuplicates(["c"])
    dealt = texts.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    dealt = dealt.select("label", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "c", "many", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, sets, about = None, [], []

        def counted() -> pa.RecordBatch:
            own, c, many = np.array(about, dtype=np.int64).reshape(-1, 3).T
            others = _linked(sets, own, many, now[1] != now[2], num, den)
            return pa.RecordBatch.from_arrays([pa.array(c), pa.array(others)], ["c", "others"])

        for b in batches:
            label, i, j, own, c, many = (b.column(k).to_numpy() for k in range(6))
            for at, hashes, begins in sets_of(b.column(6), size):
                for k in range(len(begins) - 1):
                    r = at + k
                    if now != (label[r], i[r], j[r]):
                        if sets:
                            yield counted()
                        now, sets, about = (label[r], i[r], j[r]), [], []
                    sets.append(hashes[begins[k] : begins[k + 1]].copy())
                    about.append((own[r], c[r], many[r]))
        if sets:
            yield counted()

    before = spark.conf.get(name)
    spark.conf.set(name, "128")
    try:
        counts = dealt.repartition("label", "i", "j").sortWithinPartitions("label", "i", "j").mapInArrow(run, "c long, others long")
        return cut(counts.groupBy("c").agg(F.sum("others").alias("others")))
    finally:
        spark.conf.set(name, before)


def similar_components(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = 3, threshold: tuple[int, int] = (9, 10)) -> DataFrame:
    """Per row: key, n_shingles, component_id (the least id reachable by links), n_links (other rows that it links with).

    All classes of a component are compared, so no link is left out. Copies are counted and never
    paired: a row links with the copies of its class and with all rows of the linked classes.
    """
    num, den = threshold
    members, links = classes(docs, key, text, size, threshold)
    filled, rows = members.filter("c IS NOT NULL").select("id", "n", "c"), members.count()
    labels = components(links)
    of_class = members.filter("c IS NOT NULL").groupBy("c")
    least = F.min(F.struct(F.col("id").isNull().alias("none"), "id", "th")).alias("of")
    kinds = of_class.agg(least, F.any_value("n").alias("n"), F.count(F.lit(1)).alias("copies"), F.min("id").alias("least"))
    kinds = cut(kinds.select("c", "of.id", "of.th", "n", "copies", "least").join(labels, "c", "left").withColumn("g", F.coalesce("label", "c")).drop("label"))
    tops = kinds.groupBy("g").agg(F.min("least").alias("top"), F.count(F.lit(1)).alias("copies"))
    placed = spread_join(kinds.select("c", "g"), tops, ["g"], kinds.count()).select("c", "top")
    others = link_counts(_prepared(docs, key, text), kinds.select("c", "id", "th", "n", "copies"), labels, size, num, den)
    degree = (F.col("copies") - 1 + F.coalesce("others", F.lit(0))).alias("n_links")
    about = cut(kinds.select("c", "copies").join(placed, "c").join(others, "c", "left").select("c", "copies", "top", degree))
    empty = members.filter("c IS NULL").select("id", "n", F.col("id").alias("top"), F.lit(0).cast("long").alias("n_links"))
    out = cut(spread_join(filled, about, ["c"], rows).select("id", "n", "top", "n_links").unionByName(empty))
    free(members)
    return out.select(F.col("id").alias(key), F.col("n").alias("n_shingles"), F.col("top").alias("component_id"), "n_links")


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = 5, threshold: tuple[int, int] = (8, 10)) -> DataFrame:
    """The documents, but of each component only one row; those without words all stay."""
    members, links = classes(docs, key, text, size, threshold)
    placed = cut(_placed(members, links).filter("g IS NOT NULL").select("id", "th", "g"))
    free(members)
    order = F.struct(F.col("id").isNull().alias("none"), "id", "th")
    chosen = placed.groupBy("g").agg(F.min(order).alias("of"), F.count(F.lit(1)).alias("copies"))
    met = spread_join(placed, chosen, ["g"], placed.count())
    gone = met.filter(~F.struct("id", "th").eqNullSafe(F.struct("of.id", "of.th"))).select("id", "th").distinct()
    twice = cut(placed.groupBy("id", "th").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("id", "th"))
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(f"`{key}`").alias("id"), F.xxhash64(text_of(f"`{text}`")).alias("th"))
    left = rows.alias("r").join(gone.alias("g"), _same_row("r", "g"), "left_anti")
    if not twice.isEmpty():  # rows that repeat id and text
        first = left.alias("r").join(twice.alias("t"), _same_row("r", "t"), "left_semi").dropDuplicates(["id", "th"])
        left = left.alias("r").join(twice.alias("t"), _same_row("r", "t"), "left_anti").unionByName(first)
    return left.select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
