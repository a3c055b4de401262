"""Benchmark decontamination by greedy string tiling with running Karp-Rabin hashes.

Tokens are words in ASCII lower case without punctuation at their ends. Shared seeds (hashes of
SEED consecutive tokens) join documents with benchmark items. For each pair that can still reach
the threshold, the longest match of unmarked tokens on both sides is marked again and again until
none of SEED tokens is left; the share of the item's tokens under marks is its coverage. Tiles
may lie in any order, so passages whose parts were moved count in full.

Only an item's rarest seeds bring pairs together. Its seeds are ranked from the most common (in
the benchmark) to the rarest; those in front whose tokens together stay under the threshold are
left out, as a document that shares no other seed with the item cannot reach it. So a seed that
thousands of items have pairs documents with few of them, and no contaminated pair is lost.

The longest match is found by bisection on its length with hashes of all unmarked windows, then
all matches of that length are marked from left to right. Lengths of tiles differ from round to
round, so an item of n tokens takes at most about sqrt(2 n) rounds, each linear in both sequences,
however repetitive they are. Every tile's tokens are compared before it is marked.

Items of under SEED tokens say too little and cover nothing; items of equal tokens count as the
one with the smallest item_id. Nulls: a null text has no tokens and a null or empty item covers
nothing; a null doc_id or item_id is kept. Ties between items go to the smaller item_id. Repeated
rows each give a row. Other columns are ignored.

The benchmark is the query set: it is sent to the workers in blocks of at most BLOCK_TOKENS
tokens, one after the other, each of which meets all documents once, so what is broadcast is
bounded however large it is. A worker indexes a block once, in flat arrays.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import repeats, store, textkit

SEED = 5
THRESHOLD = 0.6
BLOCK_TOKENS = 2_000_000
PUNCTUATION = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
PIECE = 2 << 20
RESULT = "doc_id long, n_tokens long, item_id long, coverage double, n_tiles long, contaminated boolean"


def tokens(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """64-bit names of all tokens and the texts' bounds in them."""
    words, bounds = textkit.words(texts)
    words = pc.ascii_trim(pc.ascii_lower(words), characters=PUNCTUATION)
    names = textkit.names(words)
    full = pc.greater(pc.binary_length(words), 0).to_numpy(zero_copy_only=False)
    kept = np.zeros(len(full) + 1, np.int64)
    np.cumsum(full, out=kept[1:])
    return names[full], kept[bounds]


def _free(marked: np.ndarray, size: int) -> np.ndarray:
    """Whether no token of each window of size tokens is marked."""
    total = np.concatenate([[0], np.cumsum(marked)])
    return total[size:] == total[:-size]


def tile(doc: np.ndarray, item: np.ndarray, least: int) -> tuple[int, int]:
    """(item tokens under tiles, tiles) by greedy tiling of two sequences of token names."""
    if not least or len(item) < least or len(doc) < least:
        return 0, 0
    left, right = textkit.Rolling(doc), textkit.Rolling(item)
    in_doc, in_item, tiles = np.zeros(len(doc), bool), np.zeros(len(item), bool), 0

    def common(size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Free windows of the document that the item has too, and the item's free windows: places and hashes."""
        i, j = np.flatnonzero(_free(in_doc, size)), np.flatnonzero(_free(in_item, size))
        a, b = left.windows(size)[i], right.windows(size)[j]
        same = np.isin(a, b)
        return i[same], a[same], j, b

    most = min(len(doc), len(item))
    while most >= least:
        low, high = least - 1, most  # a window of low is common, one over high is not
        while low < high:
            middle = (low + high + 1) // 2
            low, high = (middle, high) if len(common(middle)[0]) else (low, middle - 1)
        if low < least:
            break
        i, a, j, b = common(low)
        order = np.argsort(b, kind="stable")
        j, b = j[order], b[order]
        first = np.searchsorted(b, a, "left")
        following = dict(zip(first.tolist(), first.tolist(), strict=True))  # the next place of each hash
        hashes, places, upto = b.tolist(), j.tolist(), 0
        for x, h, f in zip(i.tolist(), a.tolist(), first.tolist(), strict=True):
            if x < upto:
                continue
            y = following[f]
            while y < len(places) and hashes[y] == h:
                q = places[y]
                if not in_item[q : q + low].any() and (doc[x : x + low] == item[q : q + low]).all():
                    in_doc[x : x + low] = in_item[q : q + low] = True
                    tiles, upto = tiles + 1, x + low
                    y += 1
                    break
                y += 1
            following[f] = y
        most = low - 1
    return int(in_item.sum()), tiles


class Items:
    """A block of benchmark items with an index of the seeds that can bring a document to threshold."""

    def __init__(self, rows: list[tuple[int | None, str | None]], least: int, threshold: float):
        rows = sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, r[1] or ""))
        names, at = tokens(pa.array([t for _, t in rows], pa.string()))
        self.least, self.threshold, self.ids, self.names, self.at = least, threshold, [i for i, _ in rows], names, at
        size = np.diff(at)
        own = repeats.ragged(at[:-1], np.maximum(size - least + 1, 0))
        seeds = textkit.Rolling(names).windows(least)[own]
        first = np.concatenate([[0], np.cumsum(np.maximum(size - least + 1, 0))])
        kinds, code, times = np.unique(seeds, return_inverse=True, return_counts=True)
        seen, triggers, items = set(), [], []
        for k in np.flatnonzero(size >= least).tolist():
            key = blake2b(names[at[k] : at[k + 1]].tobytes(), digest_size=16).digest()
            if key in seen:
                continue
            seen.add(key)
            mine = code[first[k] : first[k + 1]]
            each, place = np.unique(mine, return_inverse=True)
            rank = np.empty(len(each), np.int64)
            rank[np.lexsort((each, -times[each]))] = np.arange(len(each))
            # When each token is first covered as seeds are taken from the most common on.
            reached = np.full(len(mine) + 2 * (least - 1), len(each), np.int64)
            reached[least - 1 : least - 1 + len(mine)] = rank[place]
            covered = np.sort(textkit.sliding_min(reached, least))
            enough = covered[max(0, int(np.ceil(threshold * size[k] - 1e-9)) - 1)]
            chosen = each[rank >= enough]
            triggers.append(chosen)
            items.append(np.full(len(chosen), k, np.int32))
        code_of, self.holders = (np.concatenate([np.zeros(0, np.int64), *x]).astype(np.int64) for x in (triggers, items))
        order = np.argsort(code_of, kind="stable")
        self.holders = self.holders[order].astype(np.int32)
        used, counts = np.unique(code_of, return_counts=True)
        self.seeds, self.ends = kinds[used], np.concatenate([[0], np.cumsum(counts)])
        self.shift = np.uint64(64 - max(16, 4 + len(self.seeds).bit_length()))
        self.maybe = np.zeros(1 << (64 - int(self.shift)), bool)
        self.maybe[(self.seeds >> self.shift).astype(np.int64)] = True

    def judge(self, names: np.ndarray, at: np.ndarray) -> list[tuple]:
        """(item number or None, coverage, tiles) of each document: the item covered most."""
        best: list[tuple] = [(None, 0.0, 0)] * (len(at) - 1)
        there = textkit.Rolling(names).windows(self.least)
        if not len(self.seeds) or not len(there):
            return best
        may = np.flatnonzero(self.maybe[(there >> self.shift).astype(np.int64)])
        which = np.minimum(np.searchsorted(self.seeds, there[may]), len(self.seeds) - 1)
        hit = self.seeds[which] == there[may]
        may, which = may[hit], which[hit]
        who = np.searchsorted(at, may, side="right") - 1
        inside = may + self.least <= at[who + 1]
        hits = np.unique(who[inside] * len(self.seeds) + which[inside])
        for d in np.unique(hits // len(self.seeds)).tolist():
            a, b = np.searchsorted(hits, [d * len(self.seeds), (d + 1) * len(self.seeds)])
            seeds = hits[a:b] - d * len(self.seeds)
            doc = names[at[d] : at[d + 1]]
            mine = there[at[d] : at[d + 1] - self.least + 1]
            for k in np.unique(self.holders[repeats.ragged(self.ends[seeds], np.diff(self.ends)[seeds])]).tolist():
                item = self.names[self.at[k] : self.at[k + 1]]
                own = textkit.Rolling(item).windows(self.least)
                if not _reach(np.isin(own, mine), len(item), self.least) >= max(self.threshold, best[d][1]) * len(item) - 1e-9:
                    continue
                # Of the document, only tokens under shared seeds can be marked.
                near = textkit.cover(len(doc), p := np.flatnonzero(np.isin(mine, own)), p + self.least)
                edge = near & ~np.append(False, near[:-1])
                part = np.insert(doc[near], np.flatnonzero(edge[near]), _other(item))
                covered, tiles = tile(part, item, self.least)
                if covered / len(item) > best[d][1] and covered / len(item) >= self.threshold:
                    best[d] = (k, covered / len(item), tiles)
        return best


def _reach(shared: np.ndarray, size: int, least: int) -> int:
    """Tokens under shared seeds."""
    p = np.flatnonzero(shared)
    return int(textkit.cover(size, p, p + least).sum())


def _other(item: np.ndarray) -> np.uint64:
    """A name that the item does not have."""
    return next(np.uint64(x) for x in range(len(item) + 1) if not (item == np.uint64(x)).any())


_INDEX: dict[str, Items] = {}


def _indexed(token: str, rows: list, least: int, threshold: float) -> Items:
    """The worker's index of the block, kept from task to task; of one block at a time."""
    if token not in _INDEX:
        _INDEX.clear()
        _INDEX[token] = Items(rows, least, threshold)
    return _INDEX[token]


def decontaminate(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, least: int = SEED) -> DataFrame:
    """Each document with the item that it covers most, if over the threshold, and the verdict.

    Items covered less show as none, with coverage 0. doc_id may be a struct.
    """
    spark = docs.sparkSession
    store.prepare(spark)
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").alias("item"))
    size = F.coalesce(F.length("item"), F.lit(0)) / 2 + 1
    blocks = int((rows.agg(F.sum(size)).first()[0] or 0) // BLOCK_TOKENS) + 1
    own = docs.select(store.identity(docs, "doc_id"), "text")
    if blocks > 1:
        own = own.withColumn("row_key", F.xxhash64("text"))
    result = RESULT.replace("doc_id long", f"doc_id {own.schema['doc_id'].dataType.simpleString()}")
    every = None
    for b in range(blocks):
        block = rows.filter(F.pmod(F.xxhash64("item_id", "item"), F.lit(blocks)) == b) if blocks > 1 else rows
        sent = spark.sparkContext.broadcast([(r["item_id"], r["item"]) for r in block.collect()])

        def task(batches: Iterator[pa.RecordBatch], sent=sent, token=uuid.uuid4().hex) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                items = _indexed(token, sent.value, least, threshold)
                for first, piece in textkit.pieces(batch.column(1), PIECE):
                    names, at = tokens(piece)
                    best = items.judge(names, at)
                    out = [batch.column(0).slice(first, len(piece)), pa.array(np.diff(at)), pa.array([None if k is None else items.ids[k] for k, _, _ in best], pa.int64()), pa.array([c for _, c, _ in best], pa.float64()), pa.array([t for _, _, t in best], pa.int64()), pa.array([k is not None for k, _, _ in best])]
                    more = [batch.column(2).slice(first, len(piece))] if batch.num_columns > 2 else []
                    yield pa.RecordBatch.from_arrays(out + more, ["doc_id", "n_tokens", "item_id", "coverage", "n_tiles", "contaminated", "row_key"][: 6 + len(more)])

        part = own.mapInArrow(task, result + (", row_key long" if blocks > 1 else ""))
        if blocks == 1:
            return part
        part = store.written(part, "block")
        sent.destroy()
        every = part if every is None else every.unionByName(part)
    rank = F.struct("contaminated", "coverage", F.col("item_id").isNull(), -F.col("item_id"))
    pick = F.max_by(F.struct("item_id", "coverage", "n_tiles", "contaminated"), rank).alias("best")
    each = every.groupBy("doc_id", "row_key", "n_tokens").agg(pick, F.count(F.lit(1)).alias("times"))
    again = F.explode(F.sequence(F.lit(1), (F.col("times") / blocks).cast("int")))
    return each.select("doc_id", "n_tokens", "best.*", again.alias("nth")).drop("nth")
