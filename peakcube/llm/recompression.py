"""Removal of long repeats by recompression.

Words are the first symbols. A run round names every maximal run of one symbol by the symbol and
its length; a pair round deals all symbols to two sides by a hash and names every left-right
neighbour pair. A name is a hash of its parts, so equal strings get equal names in every task:
the naming is global without an exchange, and a round needs no table of names.

With each symbol goes its need: the words that must be seen to know that it stands there, whatever
surrounds them. It starts as the word itself and grows by the neighbours that a round looked at;
what depends on a text's edge has no need that a window could meet. A window decides the symbols
whose need lies inside it, and where equal windows stand they decide the same symbols. The anchor
of a window is its longest decided symbol of the highest round that has one (ties: by hash, then
the leftmost); a window that no round decides, such as one long run, is its own anchor.

Equal windows thus share an anchor, for certain and not only likely. Spark joins segments by it,
and a segment or a window is equal to another if the 128-bit digests of their words are; the names
of symbols only bring them together.

Null texts have no words; a null doc_id counts as smaller than all others; rows with the same
doc_id never remove each other. Repeated rows each give a row. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import repeats, store, textkit
from .repeats import ROW, SEGMENT

WINDOW = 50
ROUNDS = ("run", "pair") * 4
PIECE = 2 << 20
DIGEST = "doc_id long, n_words long, n_removed long, kept_sha256 string"


class Symbols(NamedTuple):
    """Symbols in order: names, words [start, stop), needs [lo, hi), and whether each opens a text."""

    name: np.ndarray
    start: np.ndarray
    stop: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    head: np.ndarray


class Edges(NamedTuple):
    """Needs that no window meets: a word before the text of each word, and one behind it."""

    before: np.ndarray
    behind: np.ndarray


def words_as_symbols(names: np.ndarray, bounds: np.ndarray) -> tuple[Symbols, Edges]:
    at, size = np.arange(len(names)), np.diff(bounds)
    begin, end = np.repeat(bounds[:-1], size), np.repeat(bounds[1:], size)
    return Symbols(names, at, at + 1, at, at + 1, begin == at), Edges(begin - 1, end + 1)


def name_runs(x: Symbols, edges: Edges) -> Symbols:
    """Every maximal run as one symbol. It needs the neighbours on both sides, which differ from it."""
    count = len(x.name)
    goes_on = np.zeros(count, bool)
    goes_on[1:] = (x.name[1:] == x.name[:-1]) & ~x.head[1:]
    first = np.flatnonzero(~goes_on)
    after = np.append(first[1:], count)
    size = (after - first).astype(np.uint64)
    name = np.where(size > 1, textkit.mix(x.name[first] * np.uint64(textkit.MIX_A) + size), x.name[first])
    beyond = np.minimum(after, count - 1)
    lo = np.where(x.head[first], edges.before[x.start[first]], x.lo[first - 1])
    hi = np.where((after < count) & ~x.head[beyond], x.hi[beyond], edges.behind[x.start[first]])
    return Symbols(name, x.start[first], x.stop[after - 1], lo, hi, x.head[first])


def name_pairs(x: Symbols, edges: Edges, salt: int) -> Symbols:
    """Every left-right pair as one symbol. A left symbol looks at the next one, a right symbol at the one before."""
    number = np.uint64(salt * textkit.BASE & (2**64 - 1))
    left = textkit.mix(x.name + number) & np.uint64(1) == 0
    has_next = np.append(~x.head[1:], False)
    joined = left & has_next & ~np.append(left[1:], True)
    kept = ~np.append(False, joined[:-1])
    after, before = np.minimum(np.arange(len(left)) + 1, len(left) - 1), np.maximum(np.arange(len(left)) - 1, 0)
    name = np.where(joined, textkit.mix(x.name * np.uint64(textkit.MIX_A) + x.name[after] + number), x.name)
    hi = np.where(left, np.where(has_next, x.hi[after], edges.behind[x.start]), x.hi)
    lo = np.where(left, x.lo, np.where(x.head, edges.before[x.start], x.lo[before]))
    stop = np.where(joined, x.stop[after], x.stop)
    return Symbols(*(c[kept] for c in (name, x.start, stop, lo, hi, x.head)))


def compress(names: np.ndarray, bounds: np.ndarray, rounds: tuple[str, ...] = ROUNDS) -> list[Symbols]:
    """The symbols of a piece's words before all rounds and after each one."""
    now, edges = words_as_symbols(names, bounds)
    out = [now]
    for number, kind in enumerate(rounds):
        if len(now.name):
            now = name_runs(now, edges) if kind == "run" else name_pairs(now, edges, number + 1)
        out.append(now)
    return out


def _least(values: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Minimum of values[a:b) for each a < b, by a table of minima over powers of two."""
    power = np.frexp((b - a).astype(np.float64))[1] - 1
    out, table, width = np.empty(len(a), values.dtype), values, 1
    for k in range(int(power.max()) + 1):
        which = np.flatnonzero(power == k)
        out[which] = np.minimum(table[a[which]], table[b[which] - width])
        table = np.minimum(table[:-width], table[width:]) if len(table) > width else table
        width *= 2
    return out


def anchors(levels: list[Symbols], start: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(name, place) of the anchor of each window; place is a number of its own for each anchor; -1: none is decided."""
    name, place, open_ = np.zeros(len(start), np.uint64), np.full(len(start), -1, np.int64), np.arange(len(start))
    for depth in range(len(levels) - 1, 0, -1):
        x = levels[depth]
        a, b = np.searchsorted(x.lo, start[open_], "left"), np.searchsorted(x.hi, start[open_] + window, "right")
        sure = a < b
        if sure.any():
            size = np.uint64(63) - np.minimum(x.stop - x.start, 63).astype(np.uint64)
            rank = repeats.ranks(size << np.uint64(26) | textkit.mix(x.name) >> np.uint64(38))
            best = (_least(rank, a[sure], b[sure]) & np.uint64((1 << repeats.PLACE) - 1)).astype(np.int64)
            which = open_[sure]
            name[which] = textkit.mix(x.name[best] + np.uint64(depth))
            place[which] = best * len(levels) + depth
        open_ = open_[~sure]
        if not len(open_):
            break
    return name, place


def finder(window: int, rounds: tuple[str, ...]):
    def find(texts: pa.Array) -> tuple[np.ndarray, ...]:
        words, bounds = textkit.words(texts)
        text, start = repeats.window_starts(bounds, window)
        if not len(start):
            none = np.zeros(0, np.int64)
            return none, none, np.zeros((0, 2), np.int64), none, none, none
        names = textkit.names(words)
        name, place = anchors(compress(names, bounds, rounds), start, window)
        bare = np.flatnonzero(place < 0)
        if len(bare):
            name[bare] = textkit.Rolling(names).windows(window)[start[bare]]
            new = np.append(True, (np.diff(bare) > 1) | (name[bare][1:] != name[bare][:-1]))
            place[bare] = -np.cumsum(new)  # windows of one run go together
        first, n = repeats.heads(text, place)
        p, who = start[first], text[first]
        body, at = textkit.joined(words)
        seg = textkit.digests(body, at[p], at[p + n - 1 + window] - 1)
        return who, name[first].view(np.int64), seg, p - bounds[who], n, np.zeros(len(n), np.int64)

    return find


def _windows(asked: DataFrame, window: int) -> DataFrame:
    """Digests (w, w2) of every window of asked segments (text; lists kind, m, p, n)."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, piece in textkit.pieces(batch.column(0), PIECE):
                words, bounds = textkit.words(piece)
                body, at = textkit.joined(words)
                (kind, m, p, n), row = repeats.asked(batch, 1, 4, lo, len(piece))
                for a in range(0, len(n), 1024):
                    part = slice(a, a + 1024)
                    which = np.repeat(np.arange(len(n))[part], n[part])
                    i = repeats.ragged((p + bounds[row])[part], n[part])
                    made = textkit.digests(body, at[i], at[i + window] - 1)
                    cols = (kind[which], m[which], i - (p + bounds[row])[which], made[:, 0], made[:, 1])
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in cols], ["kind", "m", "at", "w", "w2"])

    return asked.select("text", "kind", "m", "p", "n").mapInArrow(task, "kind long, m long, at long, w long, w2 long")


def find_repeats(rows: DataFrame, window: int = WINDOW, rounds: tuple[str, ...] = ROUNDS) -> DataFrame:
    """Intervals (ord, row_key, start, stop) of words under windows that also start in a smaller doc_id."""
    found = store.written(repeats.segment_table(rows, finder(window, rounds), PIECE).drop("off"), "segments")
    # Aggregates are written before they are joined: a join of two plain exchanges can split a hot key.
    shared = store.written(found.groupBy("anchor").agg(F.min("ord").alias("lo"), F.max("ord").alias("hi")).filter("lo < hi").select("anchor", "lo"), "anchors")
    hot = store.written(found.join(shared, "anchor"), "shared")
    store.discard(found)
    place = F.min(F.struct("ord", "row_key", "p", "n")).alias("r")
    kinds = store.written(hot.groupBy(*SEGMENT, "lo").agg(place).select(*SEGMENT, "lo", F.col("r.ord").alias("m"), "r.*").withColumn("kind", F.monotonically_increasing_id()), "kinds")
    # A segment equal to one in a smaller document goes whole.
    placed = hot.select(*ROW, *SEGMENT, "p", "n").join(kinds.select(*SEGMENT, "kind", "m"), SEGMENT)
    whole = placed.filter("ord > m").select(*ROW, F.col("p").alias("start"), (F.col("p") + F.col("n") - 1 + window).alias("stop"))
    # First occurrences of a segment whose anchor occurs earlier: window by window.
    open_ = store.written(kinds.filter("m > lo").select("anchor").distinct(), "open")
    asked = repeats.listed(kinds.join(open_, "anchor", "left_semi"), "kind", "m", "p", "n")
    windows = store.written(_windows(repeats.with_texts(rows, asked).dropDuplicates(ROW), window), "windows")
    first = store.written(windows.groupBy("w", "w2").agg(F.min("m").alias("first"), F.max("m").alias("last")).filter("first < last").select("w", "w2", "first"), "names")
    again = windows.join(first, ["w", "w2"]).filter("m > first").select("kind", "at")
    part = placed.filter("ord = m").join(again, "kind").select(*ROW, (F.col("p") + F.col("at")).alias("start"), (F.col("p") + F.col("at") + window).alias("stop"))
    return whole.unionByName(part)


def drop_repeats(docs: DataFrame, window: int = WINDOW, rounds: tuple[str, ...] = ROUNDS, texts: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and the kept text, if texts) of every document."""
    rows = repeats.keyed(docs)
    lists = store.written(repeats.listed(find_repeats(rows, window, rounds), "start", "stop"), "intervals")

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, piece in textkit.pieces(batch.column(1), PIECE):
                words, bounds = textkit.words(piece)
                keep = ~repeats.masks(batch, lo, bounds, 2)
                left = np.concatenate([[0], np.cumsum(keep)])[bounds]
                kept = words.filter(pa.array(keep))
                lists = pa.ListArray.from_arrays(pa.array(left, pa.int32()), kept) if pa.types.is_string(kept.type) else pa.LargeListArray.from_arrays(pa.array(left), kept)
                joined = pc.binary_join(lists, pa.scalar(" ", kept.type)).cast(pa.string())
                n = np.diff(bounds)
                sums = pa.array([hashlib.sha256(x).hexdigest() for x in joined.cast(pa.binary()).to_pylist()], pa.string())
                cols = [batch.column(0).slice(lo, len(piece)), pa.array(n), pa.array(n - np.diff(left)), sums]
                yield pa.RecordBatch.from_arrays(cols + [joined] * texts, ["doc_id", "n_words", "n_removed", "kept_sha256", "kept"][: 4 + texts])

    both = repeats.with_texts(rows, lists, "left").select("doc_id", "text", "start", "stop")
    return both.mapInArrow(task, DIGEST + ", kept string" * texts)
