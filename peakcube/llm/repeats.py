"""What both long-repeat operators share: routing of windows by content, and digests of what is kept.

Every window of a text is assigned to one anchor inside it, chosen by the window's content alone,
so equal windows have equal anchors at equal offsets. Consecutive windows with one anchor form a
segment. Equal windows thus meet under their anchor's name: most of them in segments that are
equal as a whole, the rest (at the ends of repeats) in different segments of one anchor. A
segment's name is a 128-bit cryptographic digest of its bytes; anchors' names only route.

Rows are told apart by ord (the doc_id) and row_key (a hash of the text) together.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import store, textkit

#: Low bits of a rank that hold the position, so that ties go to the leftmost: Spark's strings are shorter.
PLACE = 32
ROW = ["ord", "row_key"]
SEGMENT = ["anchor", "seg", "seg2"]
SEGMENTS = "ord long, row_key long, anchor long, seg long, seg2 long, p long, n long, off long"


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, text, ord (doc_id, null first) and row_key: equal for repeated rows alone."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return rows.select("doc_id", F.coalesce("doc_id", F.lit(-(2**63))).alias("ord"), F.xxhash64("text").alias("row_key"), "text")


def ranks(high: np.ndarray) -> np.ndarray:
    """Order of candidate anchors: by high (32 bits), then by position."""
    return high.astype(np.uint64) << np.uint64(PLACE) | np.arange(len(high), dtype=np.uint64)


def window_starts(bounds: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, position) of all windows of a piece."""
    count = np.maximum(np.diff(bounds) - window + 1, 0)
    return np.repeat(np.arange(len(count)), count), ragged(bounds[:-1], count)


def heads(text: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First window and number of windows of each run of windows of one text with one anchor."""
    new = np.ones(len(text), bool)
    new[1:] = (place[1:] != place[:-1]) | (text[1:] != text[:-1])
    first = np.flatnonzero(new)
    return first, np.diff(np.append(first, len(text)))


def ragged(starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """All indices of the ranges starts[i] .. starts[i] + lens[i] - 1, one after the other."""
    ends = np.cumsum(lens)
    return np.repeat(starts - (ends - lens), lens) + np.arange(ends[-1] if len(ends) else 0)


def segment_table(rows: DataFrame, find, piece_bytes: int) -> DataFrame:
    """All segments of keyed rows; find maps an Arrow array of texts to (text, anchor, digests, p, n, off)."""
    store.prepare(rows.sparkSession)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, piece in textkit.pieces(batch.column(2), piece_bytes):
                who, anchor, seg, *rest = find(piece)
                take = pa.array(who + first)
                cols = (anchor, seg[:, 0], seg[:, 1], *rest)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take), *(pa.array(x) for x in cols)], [c.split()[0] for c in SEGMENTS.split(", ")])

    return rows.select("ord", "row_key", "text").mapInArrow(task, SEGMENTS)


def with_texts(rows: DataFrame, lists: DataFrame, how: str = "inner") -> DataFrame:
    """Keyed rows with each one's lists beside it; the lists are the small side."""
    return rows.select("doc_id", *ROW, "text").join(lists.hint("shuffle_hash"), ROW, how)


def listed(places: DataFrame, *columns: str) -> DataFrame:
    """ord, row_key and lists of the columns of all its places."""
    return places.groupBy(*ROW).agg(*(F.collect_list(c).alias(c) for c in columns))


def asked(batch: pa.RecordBatch, first: int, columns: int, lo: int, rows: int) -> tuple[list[np.ndarray], np.ndarray]:
    """The flat values of the batch's list columns from first on, for rows from lo on, and each value's row."""
    lists = [batch.column(i).slice(lo, rows) for i in range(first, first + columns)]
    lens = pc.fill_null(pc.list_value_length(lists[0]), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    return [x.flatten().to_numpy(zero_copy_only=False).astype(np.int64) for x in lists], np.repeat(np.arange(rows), lens)


def masks(batch: pa.RecordBatch, lo: int, bounds: np.ndarray, first: int) -> np.ndarray:
    """Mask over a piece's positions of what the rows' interval lists (columns first and first + 1) cover."""
    (start, stop), row = asked(batch, first, 2, lo, len(bounds) - 1)
    return textkit.cover(int(bounds[-1]), start + bounds[row], stop + bounds[row])
