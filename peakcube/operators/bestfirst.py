"""Best-first branch and bound inside tasks, over rank tables small enough to broadcast.

Each query keeps a queue of open boxes; the one with the highest bound is opened next. Orders and
queues other than a heap by bound are kept as ablations: the answers agree, the probes do not.
search is one query's; search_together does the same steps for many queries at once, in whole arrays.
"""

from __future__ import annotations

import heapq
import random
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product
from math import prod

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from peakcube.functions import boxes as B
from peakcube.functions.shape import Shape
from peakcube.operators import levelwise
from peakcube.operators.pyramid import Pyramid
from peakcube.sources.scratch import prepare_workers, written

#: Cells of packed rank tables at most, about 12 bytes each in every worker; checked before collecting. And cells that
#: are folded at once when ranks are packed.
PACKED_CELLS, FOLDED_AT_ONCE = 16_000_000, 1 << 20
#: Children that a search of many queries, and a walk without pruning, look at together.
SEARCHED_AT_ONCE, WALKED_AT_ONCE = 1 << 19, 1 << 17
ORDERS = ("bound", "fifo", "lifo", "random", "sorted", "partial_first")
STATS = "probes long, pops long, pushes long, max_queue long"


class TooLarge(ValueError):
    """The rank tables asked for are over the bound; use the hybrid or the level-wise engine."""


class Places:
    """Peaks of rank 0: every cell's own place."""

    def __init__(self, sizes: list[int]):
        self.sizes = sizes

    def __getitem__(self, cell: tuple) -> int:
        out = 0
        for x, s in zip(cell, self.sizes, strict=True):
            out = out * s + x
        return out


@dataclass
class Packed:
    """Dense arrays of the ranks from low up: values (NaN: no cell) and peaks."""

    shape: Shape
    low: int
    values: list[np.ndarray]
    peaks: list[np.ndarray | Places]


def _fold_dense(values: np.ndarray, peaks: np.ndarray | None, shape: Shape) -> tuple[np.ndarray, np.ndarray]:
    """The next rank: each block's largest value and the smallest place that holds it. Without peaks, cells are their own."""
    sizes, folds = values.shape, shape.folds
    up = [-(-s // m) for s, m in zip(sizes, folds, strict=True)]
    best, spot = np.full(up, np.nan), np.full(up, -1, np.int64)
    m, rest = folds[0], values[0].size
    step = max(1, FOLDED_AT_ONCE // (rest * m)) * m
    for a in range(0, sizes[0], step):
        part = values[a : a + step]
        at = np.arange(a * rest, a * rest + part.size).reshape(part.shape) if peaks is None else peaks[a : a + step]
        wide = [-(-s // f) * f for s, f in zip(part.shape, folds, strict=True)]
        extra = [(0, w - s) for w, s in zip(wide, part.shape, strict=True)]
        split = [x for w, f in zip(wide, folds, strict=True) for x in (w // f, f)]
        axes = (*range(0, 2 * len(folds), 2), *range(1, 2 * len(folds), 2))
        blocks = lambda x, none: np.pad(x, extra, constant_values=none).reshape(split).transpose(axes).reshape(*split[::2], -1)
        v, p = blocks(np.where(np.isnan(part), -np.inf, part), -np.inf), blocks(at, -1)
        there = blocks(~np.isnan(part), False).any(axis=-1)
        top = v.max(axis=-1)
        most = np.iinfo(np.int64).max
        place = np.where((v == top[..., None]) & (p >= 0), p, most).min(axis=-1)
        best[a // m : a // m + len(top)] = np.where(there, top, np.nan)
        spot[a // m : a // m + len(top)] = np.where(there & (place < most), place, -1)
    return best, spot


@dataclass
class Lowest:
    """The lowest packed rank, which is all that is sent; workers fold the ranks above it once."""

    low: int
    values: np.ndarray
    peaks: np.ndarray | None

    def packed(self, shape: Shape) -> Packed:
        kept = self.__dict__.setdefault("kept", {})
        if shape.folds not in kept:
            kept.clear()
            values, peaks = [self.values], [self.peaks]
            for _ in range(self.low, shape.height):
                v, p = _fold_dense(values[-1], peaks[-1], shape)
                values.append(v)
                peaks.append(p)
            kept[shape.folds] = Packed(shape, self.low, values, [Places(shape.sizes) if p is None else p for p in peaks])
        return kept[shape.folds]


def collect_lowest(p: Pyramid, low: int = 0) -> Lowest:
    """Rank low as arrays, after checking the size of ranks low..height by shape.

    Tasks write their cells as a few rows of bytes, and the driver reads one part of those after the other, so it holds
    the arrays and one part.
    """
    shape, d = p.shape, p.shape.d
    total = sum(shape.cells(k) for k in range(low, shape.height + 1))
    if total > PACKED_CELLS:
        raise TooLarge(f"{total} cells from rank {low} up; the bound is {PACKED_CELLS}")
    sizes, own = shape.rank_sizes(low), low == 0 and p.peak != "none"
    at = F.lit(0).cast("long")
    for x, s in zip(shape.xs, sizes, strict=True):
        at = at * s + F.col(x)
    rows = p.straight(low).select(at.cast("int").alias("at"), F.col("val").cast("double").alias("val"), *([] if own else [F.coalesce("peak", F.lit(-1)).cast("long").alias("peak")]))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.column(i).to_numpy(zero_copy_only=False).tobytes()], pa.binary()) for i in range(b.num_columns)], names=b.schema.names)

    values = np.full(prod(sizes), np.nan)
    peaks = None if own else np.full(prod(sizes), -1, np.int64)
    for row in written(rows.mapInArrow(task, ", ".join(f"{c} binary" for c in rows.columns))).toLocalIterator():
        where = np.frombuffer(row["at"], np.int32)
        values[where] = np.frombuffer(row["val"], np.float64) * (-1 if p.least else 1)
        if not own:
            peaks[where] = np.frombuffer(row["peak"], np.int64)
    return Lowest(low, values.reshape(sizes), None if own else peaks.reshape(sizes))


def pack(p: Pyramid, low: int = 0) -> Packed:
    """Ranks low..height on the driver."""
    return collect_lowest(p, low).packed(p.shape)


def send(p: Pyramid, low: int = 0):
    """The broadcast of a pyramid's rank low, made once."""
    if low not in p.sent:
        p.sent[low] = p.ranks[0].sparkSession.sparkContext.broadcast(collect_lowest(p, low))
    return p.sent[low]


def search(t: Packed, lo: list[int], hi: list[int], *, order: str = "bound", use_peak: bool = True, prune: bool = True, top_probe: bool = False, seed: int = 0, trace: list | None = None, known: float | None = None) -> tuple:
    """(value or None, peak, probes, pops, pushes, longest queue, open boxes at the lowest packed rank).

    known: a value that the query has already; without a better one it comes back, without a peak.
    """
    sizes, folds, top = t.shape.sizes, t.shape.folds, t.shape.height
    lo, hi = [max(a, 0) for a in lo], [min(b, s) for b, s in zip(hi, sizes, strict=True)]
    best, spot, probes, pops, pushes, longest, left = known, None, 0, 0, 0, 0, []
    if any(a >= b for a, b in zip(lo, hi, strict=True)):
        return best, spot, probes, pops, pushes, longest, left

    def holds(place: int, a: list[int], b: list[int]) -> bool:
        if place < 0:  # no peak is kept
            return False
        for s, x, y in zip(reversed(sizes), reversed(a), reversed(b), strict=True):
            if not x <= place % s < y:
                return False
            place //= s
        return True

    if t.values[-1].size == 1 and not np.isnan(v := t.values[-1].flat[0]):
        whole = all(a == 0 and b == s for a, b, s in zip(lo, hi, sizes, strict=True))
        probes += top_probe or whole
        if whole or (top_probe and use_peak and holds(int(t.peaks[-1].flat[0]), lo, hi)):
            return float(v), int(t.peaks[-1].flat[0]), probes, pops, pushes, longest, left
    step = -1 if t.values[-1].size == 1 else 0
    rng, count, queue = random.Random(seed), 0, []

    def push(bound: float, a: list[int], b: list[int], rank: int) -> None:
        nonlocal count, pushes, longest
        count += 1
        key = {"bound": -bound, "partial_first": -bound, "sorted": -bound, "fifo": count, "lifo": -count, "random": rng.random()}[order]
        item = (key, count, bound, a, b, rank)
        if order == "sorted":
            queue.append(item)
            queue.sort()
        else:
            heapq.heappush(queue, item)
        pushes += 1
        longest = max(longest, len(queue))

    push(float("inf"), lo, hi, top + 1 + step)
    pushes, longest = 0, 0
    while queue:
        _, _, bound, a, b, rank = queue.pop(0) if order == "sorted" else heapq.heappop(queue)
        if prune and best is not None and bound <= best:
            if order in ("bound", "sorted", "partial_first"):
                break
            continue
        pops += 1
        r = rank - 1
        if r < t.low:
            left.append((a, b))
            continue
        span = [m**r for m in folds]
        parts = []
        for cell in product(*(range(x // w, (y - 1) // w + 1) for x, y, w in zip(a, b, span, strict=True))):
            probes += 1
            v = t.values[r - t.low][cell]
            if np.isnan(v):
                continue
            c = [max(x, k * w) for x, k, w in zip(a, cell, span, strict=True)]
            e = [min(y, (k + 1) * w, s) for y, k, w, s in zip(b, cell, span, sizes, strict=True)]
            full = all(x == k * w and y == min((k + 1) * w, s) for x, y, k, w, s in zip(c, e, cell, span, sizes, strict=True))
            parts.append((not full, -float(v), c, e, int(t.peaks[r - t.low][cell])))
        parts.sort(key=lambda x: (not x[0], x[1]) if order == "partial_first" else x[:2])
        if trace is not None:
            trace.append((r, [-x[1] for x in parts]))
        for partial, low, c, e, place in parts:
            v = -low
            if not partial or (use_peak and holds(place, c, e)):
                if best is None or v > best:
                    best, spot = v, place
            elif not prune or best is None or v > best:
                push(v, c, e, r)
    return best, spot, probes, pops, pushes, longest, left


@dataclass
class Children:
    """The rank cells that boxes meet, in row-major order for each: the box's number, bounds of the part, value, peak, and whether
    the part is the cell's whole footprint or settled. of counts the cells of each box, empty ones too; the rest leaves them out."""

    of: np.ndarray
    box: np.ndarray
    lo: list[np.ndarray]
    hi: list[np.ndarray]
    value: np.ndarray
    peak: np.ndarray
    full: np.ndarray
    settled: np.ndarray


def children(t: Packed, ranks: np.ndarray, lo: list[np.ndarray], hi: list[np.ndarray], use_peak: bool) -> Children:
    """Each box's cells of its own rank."""
    d, sizes = t.shape.d, t.shape.sizes
    spans = np.array([t.shape.span(r) for r in range(t.shape.height + 1)])
    wide = np.array([t.shape.rank_sizes(r) for r in range(t.shape.height + 1)])
    first = [a // spans[ranks, i] for i, a in enumerate(lo)]
    count = [(b - 1) // spans[ranks, i] - f + 1 for i, (b, f) in enumerate(zip(hi, first, strict=True))]
    of = np.prod(count, axis=0)
    box = np.repeat(np.arange(len(of)), of)
    rest = np.arange(len(box)) - np.repeat(np.cumsum(of) - of, of)
    cell = [rest] * d
    for i in reversed(range(d)):
        n = count[i][box]
        cell[i], rest = first[i][box] + rest % n, rest // n
    r = ranks[box]
    place = cell[0]
    for i in range(1, d):
        place = place * wide[r, i] + cell[i]
    value = np.empty(len(box))
    some = np.unique(ranks)
    for k in some:
        at = slice(None) if len(some) == 1 else r == k
        value[at] = t.values[k - t.low].reshape(-1)[place[at]]
    there = np.flatnonzero(~np.isnan(value))
    box, r, place, value = box[there], r[there], place[there], value[there]
    full, a, b = np.ones(len(box), bool), [], []
    for i in range(d):
        w = spans[r, i]
        low = cell[i][there] * w
        high = np.minimum(low + w, sizes[i])
        a.append(np.maximum(lo[i][box], low))
        b.append(np.minimum(hi[i][box], high))
        full &= (a[i] == low) & (b[i] == high)
    peak = np.empty(len(box), np.int64)
    for k in some:
        at = slice(None) if len(some) == 1 else r == k
        kept = t.peaks[k - t.low]
        peak[at] = place[at] if isinstance(kept, Places) else kept.reshape(-1)[place[at]]
    inside, left = (peak >= 0) & use_peak, peak
    for i in reversed(range(d)):
        left, x = np.divmod(left, sizes[i])
        inside &= (x >= a[i]) & (x < b[i])
    return Children(of, box, a, b, value, peak, full, full | inside)


@dataclass
class Found:
    """For each query: whether it has a value, the value, its place, and the counts; open: query, lo.., hi.. left at the lowest rank;
    tied: of the probes those of boxes whose bound equals the value, where boxes are taken by bound."""

    some: np.ndarray
    best: np.ndarray
    spot: np.ndarray
    probes: np.ndarray
    pops: np.ndarray
    pushes: np.ndarray
    longest: np.ndarray
    open: list[np.ndarray]
    tied: np.ndarray | None = None


def _begin(t: Packed, lo: np.ndarray, hi: np.ndarray, use_peak: bool, top_probe: bool) -> tuple[Found, np.ndarray, list[np.ndarray], list[np.ndarray], int]:
    """What the top cell tells, the queries that go on, the bounds of all cut to the cube, and the first rank to look at."""
    n, sizes = len(lo), t.shape.sizes
    zeros = lambda: np.zeros(n, np.int64)
    out = Found(np.zeros(n, bool), np.zeros(n), np.full(n, -1, np.int64), zeros(), zeros(), zeros(), zeros(), [])
    a = [np.maximum(lo[:, i], 0) for i in range(len(sizes))]
    b = [np.minimum(hi[:, i], s) for i, s in enumerate(sizes)]
    goes = np.all([x < y for x, y in zip(a, b, strict=True)], axis=0)
    one = t.values[-1].size == 1
    if one and not np.isnan(v := t.values[-1].flat[0]):
        whole = goes & np.all([(x == 0) & (y == s) for x, y, s in zip(a, b, sizes, strict=True)], axis=0)
        place = left = int(t.peaks[-1][(0,) * len(sizes)])
        done = np.full(n, top_probe and use_peak and place >= 0)
        for x, y, s in zip(reversed(a), reversed(b), reversed(sizes), strict=True):
            left, c = divmod(left, s)
            done &= (x <= c) & (c < y)
        done = whole | (done & goes)
        out.probes += goes & (whole | top_probe)
        out.some[done], out.best[done], out.spot[done] = True, v, place
        goes &= ~done
    return out, np.flatnonzero(goes), a, b, t.shape.height - one


def search_together(t: Packed, lo: np.ndarray, hi: np.ndarray, *, order: str = "bound", use_peak: bool = True, top_probe: bool = False, seed: int = 0) -> Found:
    """search for each row of lo and hi, with pruning: in each round every query that goes on takes one box from its queue.

    A queue is a row of keys, boxes in the order of pushes, so that the first of the largest keys is what a heap gives.
    """
    d, n = t.shape.d, len(lo)
    out, who, a, b, top = _begin(t, lo, hi, use_peak, top_probe)
    by_bound = order in ("bound", "sorted", "partial_first")
    rng = random.Random(seed)
    drawn: list[float] = []

    def keys(bound: np.ndarray, slot: np.ndarray) -> np.ndarray:
        if by_bound:
            return np.maximum(bound, np.finfo(float).min)
        if order == "random":
            while len(drawn) <= slot.max(initial=0):
                drawn.append(-rng.random())
            return np.array(drawn)[slot]
        return slot * (1.0 if order == "lifo" else -1.0)

    # all boxes ever pushed, and by query the keys and numbers of its own
    lows, highs = [x[who] for x in a], [x[who] for x in b]
    bounds, ranks = np.full(len(who), np.inf), np.full(len(who), top + 1)
    key, item = np.full((len(who), 8), -np.inf), np.zeros((len(who), 8), np.int64)
    key[:, 0], item[:, 0] = keys(bounds, np.zeros(len(who), np.int64)), np.arange(len(who))
    count, length = np.ones(len(who), np.int64), np.ones(len(who), np.int64)
    total = len(who)
    pool = [*lows, *highs, bounds, ranks]
    level, tied = np.full(n, np.nan), np.zeros(n, np.int64)  # by query the bound of its last box, and the probes of its boxes of that bound
    while len(who):
        row = np.arange(len(who))
        slot = key.argmax(axis=1)
        taken = item[row, slot]
        key[row, slot] = -np.inf
        length -= 1
        bound = pool[2 * d][taken]
        cut = out.some[who] & (bound <= out.best[who])
        row, taken = row[~cut], taken[~cut]
        out.pops[who[row]] += 1
        rank = pool[2 * d + 1][taken] - 1
        if t.low and (rank < t.low).any():
            under = rank < t.low
            out.open.append(np.stack([who[row[under]], *(pool[i][taken[under]] for i in range(2 * d))], axis=1))
            row, taken, rank = row[~under], taken[~under], rank[~under]
        if len(row):
            kids = children(t, rank, [pool[i][taken] for i in range(d)], [pool[d + i][taken] for i in range(d)], use_peak)
            q = who[row]
            out.probes[q] += kids.of
            bound = pool[2 * d][taken]
            tied[q] = np.where(level[q] == bound, tied[q], 0) + kids.of
            level[q] = bound
            last = kids.full if order == "partial_first" else ~kids.full
            sort = np.lexsort((-kids.value, last, kids.box))
            box, value, full, settled = kids.box[sort], kids.value[sort], kids.full[sort], kids.settled[sort]
            none = len(box)
            ends = np.full((2, len(row)), none)  # by box: the first full part, the first settled one of the others
            for e, hit in zip(ends, (full, settled & ~full), strict=True):
                at = np.flatnonzero(hit)[::-1]
                e[box[at]] = at
            had, limit = out.some[q], out.best[q]
            steps = [(e, np.append(value, np.nan)[e], np.append(kids.peak[sort], -1)[e]) for e in (ends if order != "partial_first" else ends[::-1])]
            if order != "partial_first":  # full parts come first, so they limit what is pushed
                e, v, _ = steps[0]
                limit = np.where((e < none) & ~(had & (v <= limit)), v, limit)
                had = had | (e < none)
            push = np.flatnonzero(~settled & (np.arange(none) < ends[1][box]) & (~had[box] | (value > limit[box])))
            for e, v, place in steps:
                better = (e < none) & ~(out.some[q] & (v <= out.best[q]))
                out.best[q[better]], out.spot[q[better]], out.some[q[better]] = v[better], place[better], True
            if len(push):
                new, of = np.bincount(box[push], minlength=len(row)), box[push]
                mine = row[of]
                spot = count[mine] + np.arange(len(push)) - np.repeat(np.cumsum(new) - new, new)
                if (more := int(spot.max()) + 1) > key.shape[1]:
                    more = max(more, key.shape[1] * 2) - key.shape[1]
                    key, item = np.pad(key, ((0, 0), (0, more)), constant_values=-np.inf), np.pad(item, ((0, 0), (0, more)))
                if total + len(push) > len(pool[0]):
                    pool = [np.concatenate([x[:total], np.empty(max(total, len(push)), x.dtype)]) for x in pool]
                part = sort[push]
                for x, y in zip(pool, [*(c[part] for c in kids.lo), *(c[part] for c in kids.hi), value[push], rank[of]], strict=True):
                    x[total : total + len(push)] = y
                key[mine, spot], item[mine, spot] = keys(value[push], spot), total + np.arange(len(push))
                total += len(push)
                count[row] += new
                length[row] += new
                out.pushes[q] += new
                out.longest[q] = np.maximum(out.longest[q], np.where(new > 0, length[row], 0))
        ended = length == 0
        if by_bound:
            ended |= cut
        if ended.any():
            goes = ~ended
            who, count, length = who[goes], count[goes], length[goes]
            used = int(count.max(initial=1))
            key, item = key[goes, :used], item[goes, :used]
    if by_bound:
        out.tied = np.where(out.some & (level == out.best), tied, 0)
    return out


def walk_together(t: Packed, lo: np.ndarray, hi: np.ndarray, use_peak: bool = True) -> Found:
    """Search without pruning: every part that is not settled is opened, so the order does not matter and no queue is kept.

    Answers, probes, pops and pushes are those of search(prune=False); places and the longest queue are left out.
    """
    d = t.shape.d
    out, who, a, b, top = _begin(t, lo, hi, use_peak, False)
    np.add.at(out.pops, who, 1)
    blocks = [(top, who, [x[who] for x in a], [x[who] for x in b])]
    while blocks:
        rank, q, lows, highs = blocks.pop()
        if rank < t.low:
            raise ValueError("without pruning all ranks have to be packed")
        span, n = t.shape.span(rank), 1
        for x, y, w in zip(lows, highs, span, strict=True):
            n = n * ((y - 1) // w - x // w + 1)
        if len(q) > 1 and n.sum() > WALKED_AT_ONCE:
            half = len(q) // 2
            blocks += [(rank, q[s], [x[s] for x in lows], [x[s] for x in highs]) for s in (slice(half), slice(half, None))]
            continue
        kids = children(t, np.full(len(q), rank), lows, highs, use_peak)
        np.add.at(out.probes, q, kids.of)
        at = q[kids.box]
        done = np.flatnonzero(kids.settled)
        out.best[at[done[~out.some[at[done]]]]] = -np.inf
        out.some[at[done]] = True
        np.maximum.at(out.best, at[done], kids.value[done])
        go = np.flatnonzero(~kids.settled)
        if len(go):
            np.add.at(out.pushes, at[go], 1)
            np.add.at(out.pops, at[go], 1)
            blocks.append((rank - 1, at[go], [x[go] for x in kids.lo], [x[go] for x in kids.hi]))
    return out


def range_max_bestfirst(queries: DataFrame, p: Pyramid, *, low: int = 0, ties: bool = True, **options) -> DataFrame:
    """qid, val, peak, probes, pops, pushes, max_queue by best-first search of every query.

    With low > 0 also open: boxes left at that rank (see range_max_hybrid). Boxes whose bound only equals the answer are
    taken last; ties=False leaves their probes out, which are then those of levelwise.opened_set for equal values too.
    """
    if options.get("order", "bound") not in ORDERS:
        raise ValueError(f"order is one of {ORDERS}")
    if not ties and (low or options.get("order", "bound") in ("fifo", "lifo", "random") or not options.get("prune", True)):
        raise ValueError("probes without ties need all ranks, an order by bound, and pruning")
    spark, d = queries.sparkSession, p.shape.d
    prepare_workers(spark)
    sent, shape = send(p, low), p.shape
    bounds, sign, opts = B.columns(d), -1.0 if p.least else 1.0, dict(options)
    pruned = opts.pop("prune", True)
    many = max(1, SEARCHED_AT_ONCE // max(prod(shape.folds), shape.cells(shape.height)))

    def singly(t: Packed, x: np.ndarray) -> Found:
        """Without pruning, one query after the other: the longest queue depends on the order."""
        rows = [search(t, r[:d], r[d:], prune=False, **opts) for r in x.tolist()]
        column = lambda i, none, kind: np.array([none if r[i] is None else r[i] for r in rows], kind)
        left = [[i, *a, *b] for i, r in enumerate(rows) for a, b in r[6]]
        return Found(np.array([r[0] is not None for r in rows]), column(0, 0, float), column(1, -1, np.int64), *(column(i, 0, np.int64) for i in range(2, 6)), [np.array(left)] if left else [])

    def task(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = sent.value.packed(shape)
        for pdf in frames:
            for at in range(0, len(pdf), many):
                part = pdf.iloc[at : at + many]
                x = part[bounds].to_numpy(np.int64)
                f = search_together(t, x[:, :d], x[:, d:], **opts) if pruned else singly(t, x)
                left = [[] for _ in range(len(part))]
                for i, *box in (r for block in f.open for r in block.tolist()):
                    left[i].append(box)
                yield pd.DataFrame({"qid": part["qid"].to_numpy(), "val": np.where(f.some, f.best * sign, np.nan), "peak": pd.array(f.spot, "Int64"), **{n: v for n, v in zip(("probes", "pops", "pushes", "max_queue"), (f.probes if ties else f.probes - f.tied, f.pops, f.pushes, f.longest), strict=True)}, "open": pd.Series(left, dtype="object")}).assign(peak=lambda y, f=f: y["peak"].mask(~f.some))

    out = queries.select("qid", *bounds).mapInPandas(task, f"qid long, val double, peak long, {STATS}, open array<array<long>>")
    out = out.withColumn("val", F.col("val").cast(dict(p.ranks[0].dtypes)["val"]))
    return out if low else out.drop("open")


def range_max_unpruned(queries: DataFrame, p: Pyramid, use_peak: bool = True) -> DataFrame:
    """qid, val, probes of best-first search without pruning, by a walk that keeps no queue."""
    d, shape, bounds, sign = p.shape.d, p.shape, B.columns(p.shape.d), -1.0 if p.least else 1.0
    prepare_workers(queries.sparkSession)
    sent = send(p)

    def task(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = sent.value.packed(shape)
        for pdf in frames:
            x = pdf[bounds].to_numpy(np.int64)
            f = walk_together(t, x[:, :d], x[:, d:], use_peak)
            yield pd.DataFrame({"qid": pdf["qid"], "val": np.where(f.some, f.best * sign, np.nan), "probes": f.probes})

    out = queries.select("qid", *bounds).mapInPandas(task, "qid long, val double, probes long")
    return out.withColumn("val", F.col("val").cast(dict(p.ranks[0].dtypes)["val"]))


def packed_from(shape: Shape) -> int:
    """The lowest rank from which all ranks can be packed."""
    for k in range(shape.height + 1):
        if sum(shape.cells(j) for j in range(k, shape.height + 1)) <= PACKED_CELLS:
            return k
    raise TooLarge(f"the highest rank has {shape.cells(shape.height)} cells; the bound is {PACKED_CELLS}")


def range_max_hybrid(queries: DataFrame, p: Pyramid, cut: int | None = None) -> DataFrame:
    """Best-first in tasks over ranks from cut up, then joins for the boxes that are still open.

    cut defaults to the lowest rank from which the tables fit the packing bound.
    """
    shape, d = p.shape, p.shape.d
    if cut is None:
        cut = packed_from(shape)
    if cut == 0:
        return range_max_bestfirst(queries, p).select("qid", "val", "peak", "probes")
    upper = range_max_bestfirst(queries, p, low=cut)
    first = upper.select("qid", "val", "peak", "probes", F.posexplode(F.concat(F.array(F.array(*[F.lit(0).cast("long")] * (2 * d))), "open")).alias("n", "box"))
    rows = first.select("qid", (F.col("n") == 0).alias("ans"), *(F.col("box")[i].alias(c) for i, c in enumerate(B.columns(d))), F.when(F.col("n") == 0, F.col("val")).alias("best"), F.when(F.col("n") == 0, F.col("peak")).alias("spot"), F.when(F.col("n") == 0, F.col("probes")).alias("probes"))
    out = levelwise.descend(rows, p.lifted(), cut - 1)
    return out.select("qid", F.col("best").alias("val"), F.col("spot").alias("peak"), "probes")


def choose_engine(shape: Shape, count: int, stored: bool = True) -> str:
    """direct for a few boxes over a table without stored ranks: building them reads more than the boxes do;
    bestfirst if all ranks fit a broadcast, else hybrid."""
    if not stored and count <= 2**shape.d:
        return "direct"
    return "bestfirst" if sum(shape.cells(k) for k in range(shape.height + 1)) <= PACKED_CELLS else "hybrid"
