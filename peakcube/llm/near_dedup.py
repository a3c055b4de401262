"""Near-duplicate groups: fast similarity sketches, banding, and exact verification on full sets.

A document's set is its distinct shingles of WORDS lower-cased words (A-Z); with fewer words, the
whole sequence is the one shingle; without words the set is empty and linked with nothing. Two
documents are linked if 100 * intersection >= percent * union; percent is PERCENT unless given.

The sketch follows the fast similarity sketching scheme: in round i < t every shingle
hashes to one of t coordinates, in round t + j all go to coordinate j, and a coordinate keeps
the smallest (round, hash). Rounds go on until every coordinate is filled, so none is ever empty,
and agreement between sketches concentrates about the similarity. Groups of ROWS coordinates give
candidates, as many as keep a link at the threshold from sharing none with a chance of at most
MISSED: 28 at 0.85, where it is (1 - 0.85**5)**28, about 7e-8, and 41 at 0.80. Sketches work on
64-bit names of shingles; every link is confirmed on the sets of whole texts, word by word.

Documents with equal sets form one class first, so copies are never paired. In a bucket, classes
are paired with its most copied class, its first one and their neighbours in order. In buckets
that those links leave in several groups, the classes outside the largest group (the query set)
are then compared with all others, in blocks of bounded size: tasks intersect the sets of a block
at once and give out links alone, so no pair becomes a row unless it is a link. No link between
different groups is lost, and links inside a group are not needed.

Nulls: a null doc_id is kept and ignored in minima; repeated rows each give a row. Other columns
are ignored. Rows are told apart by ord (the doc_id) and row_key (a hash of the text) together.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import repeats, store, textkit
from .components import components

WORDS, PERCENT = 5, 85
#: Coordinates of a band, and the largest chance that a link at the threshold shares no band.
ROWS, MISSED = 5, 1e-7
PIECE = 1 << 20
#: Shingles of one block of a bucket's query set, and of what it is compared with.
ASKED, HELD = 300_000, 600_000
LOW = np.uint64((1 << 48) - 1)


def bands_of(percent: int) -> int:
    """The fewest bands of ROWS coordinates that keep the chance of a miss at the threshold to MISSED."""
    if not 0 < percent <= 100:
        raise ValueError("percent must be over 0 and at most 100")
    return 1 if percent == 100 else math.ceil(math.log(MISSED) / math.log1p(-((percent / 100) ** ROWS)))


def agree_of(percent: int) -> int:
    """Candidates whose sketches agree on fewer coordinates are over 6 deviations below the threshold."""
    t, s = bands_of(percent) * ROWS, percent / 100
    return int(t * (s - 6 * (s * (1 - s) / t) ** 0.5))


COORDINATES = bands_of(PERCENT) * ROWS
SCANNED = "doc_id long, ord long, row_key long, n_shingles long, k1 long, k2 long, sketch binary"


def shingle_sets(texts: pa.Array) -> list[np.ndarray]:
    """Sorted distinct shingle names of each text."""
    words, at = textkit.words(pc.ascii_lower(pc.fill_null(texts, "")))
    rolling = textkit.Rolling(textkit.names(words))
    windows = rolling.windows(WORDS)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        if b - a >= WORDS:
            out.append(np.unique(windows[a : b - WORDS + 1]))
        else:
            out.append(rolling.slices(np.array([a]), np.array([b])) if b > a else windows[:0])
    return out


def exact_sets(texts: pa.Array) -> list[np.ndarray]:
    """Sorted distinct shingles of each text as numbers, equal among these texts where all words are."""
    words, at = textkit.words(pc.ascii_lower(pc.fill_null(texts, "")))
    codes = np.append(words.dictionary_encode().indices.to_numpy().astype(np.int64) + 1, np.zeros(WORDS, np.int64))
    n = np.diff(at)
    count = np.where(n >= WORDS, n - WORDS + 1, np.minimum(n, 1))
    start, end = repeats.ragged(at[:-1], count), np.repeat(at[1:], count)
    kinds, named = int(codes.max(initial=0)) + 1, codes[start]
    for k in range(1, WORDS):  # a number for each pair of a number and the next word; none stands behind a short text
        named = np.unique(named * kinds + np.where(start + k < end, codes[start + k], 0), return_inverse=True)[1]
    ends = np.cumsum(count)
    return [np.unique(named[b - c : b]) for b, c in zip(ends.tolist(), count.tolist(), strict=True)]


def sketches(sets: list[np.ndarray], t: int = COORDINATES) -> np.ndarray:
    """Sketch of each set (rows; all ones for an empty set), its t coordinates cut to 16 bits."""
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    best = np.full(len(sets) * t, np.iinfo(np.uint64).max, np.uint64)
    items = np.concatenate([*sets, np.zeros(0, np.uint64)])
    rows = np.repeat(np.arange(len(sets)) * t, sizes)
    for i in range(2 * t):
        if not len(items):
            break
        hashed = textkit.mix(items + np.uint64((i + 1) * textkit.BASE & (2**64 - 1)))
        bins = rows + ((hashed >> np.uint64(48)) * np.uint64(t) >> np.uint64(16)).astype(np.int64) if i < t else rows + (i - t)
        np.minimum.at(best, bins, np.uint64(i << 48) | (hashed & LOW))
        open_ = (best.reshape(-1, t) == np.iinfo(np.uint64).max).any(axis=1)
        still = open_[rows // t]
        if not still.all():
            items, rows = items[still], rows[still]
    return (textkit.mix(best) >> np.uint64(48)).astype("<u2").reshape(-1, t)


def scan(docs: DataFrame, coordinates: int = COORDINATES) -> DataFrame:
    """doc_id, ord, row_key, set size, 128-bit set name and sketch of every row."""
    store.prepare(docs.sparkSession)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, piece in textkit.pieces(batch.column(3), PIECE):
                sets = shingle_sets(piece)
                drawn = sketches(sets, coordinates)
                names = [xxhash.xxh3_128_intdigest(s.data) for s in sets]
                halves = [pa.array(np.array([x >> s & (2**64 - 1) for x in names], np.uint64).view(np.int64)) for s in (64, 0)]
                yield pa.RecordBatch.from_arrays([*(batch.column(i).slice(first, len(piece)) for i in range(3)), pa.array(map(len, sets), pa.int64(), size=len(sets)), *halves, pa.array([x.tobytes() for x in drawn], pa.binary())], ["doc_id", "ord", "row_key", "n_shingles", "k1", "k2", "sketch"])

    return docs.select("doc_id", "ord", "row_key", "text").mapInArrow(task, SCANNED)


def _likely(pairs: DataFrame, percent: int) -> DataFrame:
    """Of pairs (a, b, na, nb, sa, sb): those whose sizes and sketches allow a link."""
    store.prepare(pairs.sparkSession)
    coordinates, least = bands_of(percent) * ROWS, agree_of(percent)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            left, right = (np.frombuffer(b"".join(batch.column(c).to_pylist()), "<u2").reshape(-1, coordinates) for c in (2, 3))
            keep = pa.array((left == right).sum(axis=1) >= least) if batch.num_rows else pa.array([], pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(keep)

    sized = pairs.filter((F.col("na") * percent <= F.col("nb") * 100) & (F.col("nb") * percent <= F.col("na") * 100))
    return sized.select("a", "b", "sa", "sb").mapInArrow(task, "a long, b long").distinct()


def _confirmed(pairs: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """Of pairs (a, b): the links, by the whole texts of (node, text)."""
    both = pairs.join(texts.select(F.col("node").alias("a"), F.col("text").alias("ta")), "a").join(texts.select(F.col("node").alias("b"), F.col("text").alias("tb")), "b")

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, piece in textkit.pieces(pc.binary_join_element_wise(batch.column(2), batch.column(3), ""), 4 * PIECE):
                pairs = list(zip(*(batch.column(c).slice(lo, len(piece)).to_pylist() for c in (0, 1)), strict=True))
                first: dict = {}  # each text of the piece once
                for i, (a, b) in enumerate(pairs):
                    first.setdefault(a, (2, lo + i))
                    first.setdefault(b, (3, lo + i))
                texts = pa.concat_arrays([batch.column(c).take(pa.array([i for k, i in first.values() if k == c], pa.int64())) for c in (2, 3)])
                nodes = [x for c in (2, 3) for x, (k, _) in first.items() if k == c]
                sets = dict(zip(nodes, exact_sets(texts), strict=True))
                keep = []
                for a, b in pairs:
                    x, y = sets[a], sets[b]
                    shared = len(np.intersect1d(x, y, assume_unique=True))
                    keep.append(100 * shared >= percent * (len(x) + len(y) - shared))
                yield pa.RecordBatch.from_arrays([batch.column(c).slice(lo, len(piece)) for c in (0, 1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.select("a", "b", "ta", "tb").mapInArrow(task, "a long, b long")


def _across(open_: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """Links (a, b) between different groups in one bucket; open_: bucket, node, root, n."""
    by_root = open_.groupBy("bucket", "root").agg(F.sum("n").alias("n"))
    main = by_root.groupBy("bucket").agg(F.max_by("root", F.struct("n", "root")).alias("main"), F.max("n").alias("inside"), F.sum("n").alias("all"))
    main = main.select("bucket", "main", (1 + F.floor((F.col("all") - F.col("inside")) / ASKED)).alias("rows"), (1 + F.floor(F.col("all") / HELD)).alias("cols"))
    placed = open_.join(main, "bucket").withColumn("h", F.xxhash64("node"))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    asked = placed.filter("root <> main").select("bucket", F.pmod("h", F.col("rows")).alias("i"), every("cols").alias("j"), F.lit(0).alias("side"), "node", "root")
    held = placed.select("bucket", every("rows").alias("i"), F.pmod("h", F.col("cols")).alias("j"), F.lit(1).alias("side"), "node", "root")
    blocks = asked.unionByName(held).join(texts, "node").repartition(width, "bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "side")

    def links(group: list[tuple]) -> tuple[list[int], list[int]]:
        node, root, side = (np.array([g[k] for g in group], np.int64) for k in range(3))
        sets = [g[3] for g in group]
        size = np.fromiter(map(len, sets), np.int64, len(sets))
        ids = np.unique(np.concatenate(sets), return_inverse=True)[1]
        at = np.cumsum(size) - size
        held = np.flatnonzero(side == 1)
        if not len(held) or len(held) == len(side):
            return [], []
        first = at[held[0]]
        flags, out = np.zeros(ids.max() + 1, np.int32), ([], [])
        for x in range(held[0]):
            own = ids[at[x] : at[x] + size[x]]
            flags[own] = 1
            shared = np.add.reduceat(flags[ids[first:]], at[held] - first)
            flags[own] = 0
            for y in held[(100 * shared >= percent * (size[x] + size[held] - shared)) & (root[held] != root[x])]:
                out[0].append(int(node[x]))
                out[1].append(int(node[y]))
        return out

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, group = None, []
        for batch in batches:
            sets = shingle_sets(batch.column(6))
            for k, row in enumerate(zip(*(batch.column(c).to_pylist() for c in range(6)), strict=True)):
                if group and row[:3] != now:
                    yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in links(group)], ["a", "b"])
                    group = []
                now = row[:3]
                group.append((row[4], row[5], row[3], sets[k]))
        if group:
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in links(group)], ["a", "b"])

    return blocks.select("bucket", "i", "j", "side", "node", "root", "text").mapInArrow(task, "a long, b long").distinct()


def near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id reachable by links) and kept, for every row.

    Beside them ord and row_key, equal for rows of one doc_id and text, and group, a number for each
    component (null for a row without words), which also tells apart documents without doc_id.
    """
    rows = repeats.keyed(docs)
    scanned = store.written(scan(rows, bands_of(percent) * ROWS), "sketches")
    classes = scanned.filter("n_shingles > 0").groupBy("k1", "k2").agg(F.min("doc_id").alias("least"), F.min(F.struct(*repeats.ROW)).alias("row"), F.first("n_shingles").alias("n"), F.count(F.lit(1)).alias("times"), F.first("sketch").alias("sketch"))
    classes = store.written(classes.withColumn("node", F.monotonically_increasing_id()), "classes")

    width = 2 * ROWS
    bands = F.transform(F.sequence(F.lit(0), F.lit(bands_of(percent) - 1)), lambda i: F.xxhash64(i, F.substring(F.col("sketch"), i * width + 1, F.lit(width))))
    placed = classes.select("node", "n", "times", F.explode(bands).alias("bucket"))
    most = F.max_by("node", F.struct("times", -F.col("node"))).alias("most")
    shared = placed.groupBy("bucket").agg(F.min("node").alias("first"), F.max("node").alias("last"), most).filter("first < last").drop("last")
    shared = store.written(shared, "shared")
    members = store.written(placed.join(shared, "bucket"), "buckets")

    info = classes.select("node", "n", "sketch")

    def told(pairs: DataFrame) -> DataFrame:
        a, b = (info.select(F.col("node").alias(x), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}")) for x in "ab")
        return pairs.join(a, "a").join(b, "b")

    # Neighbours within a bucket, in parts of it so that a hot bucket is many tasks' work.
    part = F.shiftright(F.col("node"), 12)
    beside = Window.partitionBy("bucket", part).orderBy("node")
    near = members.withColumn("prior", F.lag("node").over(beside))
    star = near.select(F.col("node").alias("a"), F.explode(F.array("first", "most", "prior")).alias("b")).filter("b is not null and a <> b").distinct()
    likely = store.written(_likely(told(star), percent), "pairs")

    # The texts of classes that share a bucket, one for each class.
    wanted = members.select("node").distinct().join(classes.select("node", "row.*"), "node")
    texts = rows.select(*repeats.ROW, "text").join(wanted, repeats.ROW)
    texts = store.written(texts.dropDuplicates(["node"]).select("node", "text"), "texts")
    links = store.written(_confirmed(likely, texts, percent), "links")
    roots = store.written(components(links), "roots")

    # Buckets whose classes are still in several groups.
    grouped = members.select("bucket", "node", "n").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    mixed = grouped.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).filter("lo < hi").select("bucket")
    mixed = store.written(mixed, "mixed-buckets")
    open_ = store.written(grouped.join(mixed, "bucket"), "mixed")
    across = store.written(_across(open_, texts, store.width(docs, docs.sparkSession), percent), "across")
    more = store.written(_confirmed(across, texts, percent), "links")
    if not more.isEmpty():
        roots = store.written(components(links.unionByName(more)), "roots")

    ends = classes.select("k1", "k2", "node", "least").join(roots, "node")
    group = ends.groupBy("root").agg(F.min("least").alias("smallest"))
    named = ends.join(group, "root").select("node", "root", "smallest")
    single = classes.select("k1", "k2", "least", "node")
    label = single.join(named, "node", "left").select("k1", "k2", F.coalesce("smallest", "least").alias("component"), F.coalesce("root", "node").alias("group"))
    out = scanned.join(label, ["k1", "k2"], "left").withColumn("component_id", F.when(F.col("n_shingles") > 0, F.col("component")).otherwise(F.col("doc_id")))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"), *repeats.ROW, "group")
