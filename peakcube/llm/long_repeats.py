"""Removal of byte strings of WINDOW bytes that occur more than once, by sharded suffix arrays.

All windows are routed by content (see repeats.py): the anchor of a window is the GRAM-byte string
of least rank inside it. Segments that occur twice as a whole repeat in every window, which counts
alone decide. What remains are segments that occur once but share an anchor with others: the ends
of repeats. Their bytes, and one copy of every other segment of those anchors, are dealt out by
anchor; each task builds suffix arrays of whole anchors' segments by induced sorting and reads
repeated windows off the permuted common prefixes.

An anchor with over CROWD different segments would make one task too large. All its segments are
aligned by the anchor, so their windows are cut into blocks of offsets from it, and a block's key
takes in the bytes that all its windows share: segments of one anchor that differ there part, and
most that do not are now equal as a whole. Blocks get narrower until no key is crowded; at the
last, a block is one window and equal by its key. So every shard is bounded, whatever the data.

Texts are UTF-8 bytes; nulls are empty; matches never cross documents; windows of one document
may match each other and overlap. Repeated rows are repeats of each other and each give a row; a
null doc_id is kept. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import repeats, store, textkit
from .repeats import ROW, SEGMENT
from .suffix_array import repeated

WINDOW, GRAM = 400, 48
#: Different segments of one anchor (of at most 2 * WINDOW - GRAM bytes each) that one task takes.
CROWD = 2000
#: Offsets of a block, from step to step; the last step is one window.
BLOCKS = (32, 4, 1)
PIECE = 1 << 20
#: Bytes of segments in one suffix array; an anchor's segments stay together.
SHARD = 2 << 20
DIGEST = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
#: Where a segment stands: its row, first window, windows, and the anchor's offset in the first one.
PLACE = ["ord", "row_key", "p", "n", "off"]


def finder(window: int, gram: int):
    def find(texts: pa.Array) -> tuple[np.ndarray, ...]:
        body, bounds = textkit.spans(pc.fill_null(texts, ""))
        text, start = repeats.window_starts(bounds, window)
        if not len(start):
            none = np.zeros(0, np.int64)
            return none, none, np.zeros((0, 2), np.int64), none, none, none
        name = textkit.Rolling(body).windows(gram)
        rank = repeats.ranks(textkit.mix(name ^ np.uint64(textkit.MIX_A)) >> np.uint64(32))
        least = textkit.sliding_min(rank, window - gram + 1)
        anchor = (least[start] & np.uint64((1 << repeats.PLACE) - 1)).astype(np.int64)
        first, n = repeats.heads(text, anchor)
        p, who, at = start[first], text[first], anchor[first]
        return who, name[at].view(np.int64), textkit.digests(body, p, p + n - 1 + window), p - bounds[who], n, at - p

    return find


def _by_suffix_arrays(asked: DataFrame, window: int, width: int) -> DataFrame:
    """(ord, row_key, start, stop) of runs of windows that occur again under their anchor.

    asked: texts with lists (anchor, p, n, open) of segments; those not open are known to repeat.
    """

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, piece in textkit.pieces(batch.column(2), PIECE):
                body, bounds = textkit.spans(piece)
                (anchor, p, n, open_), row = repeats.asked(batch, 3, 4, lo, len(piece))
                start, size = bounds[row] + p, n - 1 + window
                ends = np.concatenate([[0], np.cumsum(size)])
                for a in range(0, len(n), 2048):
                    b = min(a + 2048, len(n))
                    bytes_ = body[repeats.ragged(start[a:b], size[a:b])]
                    made = pa.Array.from_buffers(pa.binary(), b - a, [None, pa.py_buffer((ends[a : b + 1] - ends[a]).astype(np.int32)), pa.py_buffer(bytes_)])
                    who = pa.array(row[a:b] + lo)
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(who), batch.column(1).take(who), *(pa.array(x[a:b]) for x in (anchor, p, n, open_)), made], ["ord", "row_key", "anchor", "p", "n", "open", "body"])

    def solve(held: list[tuple]) -> pa.RecordBatch:
        row, key, p, n, open_ = (np.array([h[c] for h in held], np.int64) for c in (0, 1, 3, 4, 5))
        sizes = np.array([len(h[6]) for h in held], np.int64)
        first = np.cumsum(sizes + 1) - sizes - 1
        text = np.zeros(int(sizes.sum()) + len(held), np.int64)  # 0 ends a segment
        text[repeats.ragged(first, sizes)] = np.frombuffer(b"".join(h[6] for h in held), np.uint8).astype(np.int64) + 1
        found = repeated(text, window)
        own = np.searchsorted(first, found, side="right") - 1
        inside = (found - first[own] < n[own]) & (open_[own] > 0)
        found, own = found[inside], own[inside]
        new = np.ones(len(found), bool)
        new[1:] = (found[1:] != found[:-1] + 1) | (own[1:] != own[:-1])
        heads = np.flatnonzero(new)
        tails = np.append(heads[1:], len(found)) - 1 if len(found) else heads
        who = own[heads]
        shift = p[who] - first[who]
        return pa.RecordBatch.from_arrays([pa.array(row[who]), pa.array(key[who]), pa.array(found[heads] + shift), pa.array(found[tails] + shift + window)], [*ROW, "start", "stop"])

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, anchor = 0, None
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if size >= SHARD and row[2] != anchor:
                    yield solve(held)
                    held, size = [], 0
                anchor = row[2]
                held.append(row)
                size += len(row[6])
        if held:
            yield solve(held)

    parts = asked.select(*ROW, "text", "anchor", "p", "n", "open").mapInArrow(cut, "ord long, row_key long, anchor long, p long, n long, open long, body binary")
    dealt = parts.repartition(width, "anchor").sortWithinPartitions("anchor")
    return dealt.mapInArrow(task, "ord long, row_key long, start long, stop long")


def _blocks(asked: DataFrame, window: int, block: int) -> DataFrame:
    """Segments cut into blocks of offsets, under keys that take in what a block's windows share."""

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, piece in textkit.pieces(batch.column(2), PIECE):
                body, bounds = textkit.spans(piece)
                (anchor, p, n, off, open_), row = repeats.asked(batch, 3, 5, lo, len(piece))
                low, high = (off - n + 1) // block, off // block  # blocks of the least and the greatest offset
                count = high - low + 1
                each = np.repeat(np.arange(len(n)), count)
                b = repeats.ragged(low, count)
                far = np.minimum(off[each], b * block + block - 1)
                near = np.maximum((off - n + 1)[each], b * block)
                q = p[each] + off[each] - far
                start, here = bounds[row[each]] + q, bounds[row[each]] + p[each] + off[each]
                core = textkit.digests(body, here - b * block, here - b * block - block + 1 + window)[:, 0]
                key = textkit.mix(core.view(np.uint64) + textkit.mix(anchor[each].view(np.uint64) + b.astype(np.uint64))).view(np.int64)
                m = far - near + 1
                seg = textkit.digests(body, start, start + m - 1 + window)
                who = pa.array(row[each] + lo)
                cols = (key, seg[:, 0], seg[:, 1], q, m, far, open_[each])
                yield pa.RecordBatch.from_arrays([batch.column(0).take(who), batch.column(1).take(who), *(pa.array(x) for x in cols)], [*ROW, *SEGMENT, "p", "n", "off", "open"])

    return asked.select(*ROW, "text", "anchor", "p", "n", "off", "open").mapInArrow(task, "ord long, row_key long, anchor long, seg long, seg2 long, p long, n long, off long, open long")


def _span(window: int) -> list:
    return [*ROW, F.col("p").alias("start"), (F.col("p") + F.col("n") - 1 + window).alias("stop")]


def find_repeats(rows: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """Intervals (ord, row_key, start, stop) of bytes under windows that start elsewhere too."""
    width = store.width(rows, rows.sparkSession)
    texts = lambda places: repeats.with_texts(rows, repeats.listed(places, "anchor", "p", "n", "off", "open")).dropDuplicates(ROW)
    found = store.written(repeats.segment_table(rows, finder(window, gram), PIECE), "segments")
    # Aggregates are written before they are joined: a join of two plain exchanges can split a hot key.
    shared = store.written(found.groupBy("anchor").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select("anchor"), "anchors")
    hot = store.written(found.join(shared, "anchor"), "shared")
    store.discard(found)
    kinds = hot.groupBy(*SEGMENT).agg(F.count(F.lit(1)).alias("times"), F.min(F.struct(*PLACE)).alias("r"))
    kinds = store.written(kinds.select(*SEGMENT, "r.*", (F.col("times") == 1).cast("long").alias("open")), "kinds")
    many = hot.join(kinds.filter("open = 0").select(*SEGMENT), SEGMENT, "left_semi")
    out, solved = many.select(*_span(window)), None
    for block in (*BLOCKS, None):
        # Anchors with a segment that occurs once, beside others.
        left = kinds.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds"), F.max("open").alias("some")).filter("kinds > 1 and some = 1")
        left = store.written(left.select("anchor", (F.col("kinds") > CROWD).alias("crowded")), "open")
        now = kinds.join(left.filter("not crowded").select("anchor"), "anchor", "left_semi")
        solved = now if solved is None else solved.unionByName(now)
        crowds = left.filter("crowded").select("anchor")
        if block is None or crowds.isEmpty():
            break
        parts = store.written(_blocks(texts(kinds.join(crowds, "anchor", "left_semi")), window, block), "blocks")
        again = parts.groupBy(*SEGMENT).agg(F.count(F.lit(1)).alias("times"), F.min("open").alias("least"), F.min(F.struct(*PLACE)).alias("r"))
        kinds = store.written(again.select(*SEGMENT, "r.*", ((F.col("times") == 1) & (F.col("least") == 1)).cast("long").alias("open")), "kinds")
        twice = parts.filter("open = 1").join(kinds.filter("open = 0").select(*SEGMENT), SEGMENT, "left_semi")
        out = out.unionByName(twice.select(*_span(window)))
    return out.unionByName(_by_suffix_arrays(texts(solved), window, width))


def drop_repeats(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, texts: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and the kept bytes, if texts) of every document."""
    rows = repeats.keyed(docs)
    lists = store.written(repeats.listed(find_repeats(rows, window, gram), "start", "stop"), "intervals")

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, piece in textkit.pieces(batch.column(1), PIECE):
                body, bounds = textkit.spans(pc.fill_null(piece, ""))
                gone = repeats.masks(batch, lo, bounds, 2)
                left = np.concatenate([[0], np.cumsum(~gone)])[bounds]
                begins = gone.copy()
                inner = np.ones(len(body), bool)
                inner[bounds[:-1][bounds[:-1] < len(body)]] = False
                begins[1:] &= ~(gone[:-1] & inner[1:])
                runs = np.diff(np.concatenate([[0], np.cumsum(begins)])[bounds])
                kept = body[~gone].tobytes()
                parts = [kept[a:b] for a, b in zip(left[:-1].tolist(), left[1:].tolist(), strict=True)]
                n = np.diff(bounds)
                cols = [batch.column(0).slice(lo, len(piece)), pa.array(n), pa.array(n - np.diff(left)), pa.array(runs), pa.array([hashlib.sha256(x).hexdigest() for x in parts], pa.string())]
                yield pa.RecordBatch.from_arrays(cols + [pa.array(parts, pa.binary())] * texts, ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: 5 + texts])

    both = repeats.with_texts(rows, lists, "left").select("doc_id", "text", "start", "stop")
    return both.mapInArrow(task, DIGEST + ", kept binary" * texts)
