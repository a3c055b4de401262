"""Mixing sources to target weights by min-cost flow over membership patterns.

Documents are aggregated by the set of sources that they belong to (their pattern). Each pattern
offers its tokens once, twice and so on at rising cost a copy; each source takes up to its target
quota from the patterns that contain it. The cheapest flow says how many tokens every pattern
gives; whole copies go to all its documents and the rest to documents in seeded order: a pass takes
the longest run of documents that fit the gap, in that order and without those longer than the gap,
and passes go on until no untaken document fits what is left. The document that ends a pass is
longer than the gap it leaves, so every pass shrinks the choice; in an order that knows nothing of
sizes the number of passes grows like the logarithm of the documents.

Patterns are the only thing that reaches the driver, and at most MOST_PATTERNS of them. With more,
where documents have one source each, quotas come from aggregates alone: sources not above a level
times their weight are filled to their limit, and the level is raised until no other one joins
them; a source then gives its own quota, which is the cheapest flow. More patterns than that of
sources that overlap raise an error.

Nulls: a null text has size 0, a null doc_id is kept, a null source is a source, last in order.
Repeated rows each give a row and are chosen one by one; other columns are ignored. An empty table
gives no rows.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from itertools import accumulate

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import store

WORD = r"[^\x20\x09-\x0D]+"
MOST_PATTERNS = 100_000
#: Seeded order is cut into this many equal ranges of its hash to find where a quota ends.
RANGES = 1 << 16
#: A pass over a pattern: its gap, the range that its run ends in (null: all fitted), and its last document in that range.
PASS = "array<struct<gap:long,last:int,order:long,row:long>>"


def size_of(text: Column) -> Column:
    """Number of words."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def quotas(sizes: dict[str | None, int], weights: tuple[float, ...] = (5, 2, 1), share: float = 1.0, most: float = 3.0) -> dict[str | None, float]:
    """Targets: share of all tokens by weights (repeating over sources by code point, null last), none above most times its source; excess is dealt anew by weight."""
    order = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    left, open_, out = share * sum(sizes.values()), list(order), dict.fromkeys(order, 0.0)
    while open_:
        total = sum(weight[s] for s in open_)
        full = [s for s in open_ if left * weight[s] / total > most * sizes[s]]
        if not full:
            out.update({s: left * weight[s] / total for s in open_})
            break
        for s in full:
            out[s] = most * sizes[s]
            left -= out[s]
        open_ = [s for s in open_ if s not in full]
    return out


class Flow:
    """Min-cost flow by successive shortest paths with potentials; whole numbers throughout."""

    def __init__(self):
        self.out: dict = defaultdict(list)
        self.to, self.cap, self.cost = [], [], []

    def edge(self, a, b, cap: int, cost: int) -> int:
        for x, y, c, w in ((a, b, cap, cost), (b, a, 0, -cost)):
            self.out[x].append(len(self.to))
            self.to.append(y)
            self.cap.append(c)
            self.cost.append(w)
        return len(self.to) - 2

    def run(self, source, sink) -> None:
        potential = defaultdict(int)
        while True:
            dist, via, heap, n = {source: 0}, {}, [(0, 0, source)], 0
            while heap:
                d, _, a = heapq.heappop(heap)
                if d > dist[a]:
                    continue
                for e in self.out[a]:
                    b = self.to[e]
                    if self.cap[e] and (new := d + self.cost[e] + potential[a] - potential[b]) < dist.get(b, 1 << 62):
                        dist[b], via[b], n = new, e, n + 1
                        heapq.heappush(heap, (new, n, b))
            if sink not in dist:
                return
            reach = dist[sink]
            for a in self.out:
                potential[a] += min(dist.get(a, reach), reach)
            path, a = [], sink
            while a != source:
                path.append(via[a])
                a = self.to[via[a] ^ 1]
            push = min(self.cap[e] for e in path)
            for e in path:
                self.cap[e] -= push
                self.cap[e ^ 1] += push


def route(patterns: dict[str, tuple[list, int]], targets: dict, copies: int = 3) -> dict[str, dict]:
    """Tokens that each pattern (name: its sources, its size) gives to each of its sources."""
    flow, gives = Flow(), []
    for name, (members, size) in sorted(patterns.items()):
        for copy in range(copies):
            flow.edge("from", ("pattern", name), size, copy * (copy + 1) // 2)
        gives += [(name, s, flow.edge(("pattern", name), ("source", s), copies * size, 0)) for s in members]
    for s, t in targets.items():
        flow.edge(("source", s), "to", round(t), 0)
    flow.run("from", "to")
    out: dict[str, dict] = {name: {} for name in patterns}
    for name, s, e in gives:
        out[name][s] = flow.cap[e ^ 1]
    return out


def _taken() -> Column:
    """Whether one of the passes took the row."""

    def by(p: Column) -> Column:
        within = (F.col("piece") == p["last"]) & ((F.col("order") < p["order"]) | ((F.col("order") == p["order"]) & (F.col("row") <= p["row"])))
        return (F.col("size") <= p["gap"]) & (p["last"].isNull() | (F.col("piece") < p["last"]) | F.coalesce(within, F.lit(False)))

    return F.coalesce((F.col("size") > 0) & F.exists("passes", by), F.lit(False))


def _passes(rows: DataFrame, plan: DataFrame, told) -> DataFrame:
    """pattern and its passes; plan: pattern and rest, the tokens to take. Every pass writes the patterns' state."""
    by_range = Window.partitionBy("pattern").orderBy("piece")
    at_end = Window.partitionBy("pattern").orderBy("order", "row").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    state = store.written(plan.select("pattern", F.col("rest").alias("gap"), F.expr(f"cast(array() as {PASS})").alias("passes"), (F.col("rest") > 0).alias("going")), "passes")
    while not state.filter("going").isEmpty():
        going = state.filter("going").select("pattern", "gap", "passes")
        fits = rows.join(told(going), "pattern").filter((F.col("size") > 0) & (F.col("size") <= F.col("gap")) & ~_taken())
        ranges = fits.groupBy("pattern", "piece").agg(F.sum("size").alias("held"), F.first("gap").alias("most"))
        upto = ranges.withColumn("upto", F.sum("held").over(by_range))
        ends = upto.groupBy("pattern").agg(F.min(F.when(F.col("upto") > F.col("most"), F.col("piece"))).alias("last"), F.coalesce(F.max(F.when(F.col("upto") <= F.col("most"), F.col("upto"))), F.lit(0)).alias("before"))
        ends = store.written(ends, "ends")
        inside = fits.join(told(ends), "pattern").filter(F.col("piece") == F.col("last")).withColumn("upto", F.col("before") + F.sum("size").over(at_end)).filter(F.col("upto") <= F.col("gap"))
        cut = inside.groupBy("pattern").agg(F.max("upto").alias("upto"), F.max(F.struct("order", "row")).alias("cut"))
        found = ends.join(cut, "pattern", "left").select("pattern", "last", F.coalesce("upto", "before").alias("took"), F.col("cut.order").alias("order"), F.col("cut.row").alias("row"))
        left = F.col("gap") - F.coalesce("took", F.lit(0))
        here = F.struct(F.col("gap").alias("gap"), F.col("last").alias("last"), F.col("order").alias("order"), F.col("row").alias("row"))
        done = F.when(F.col("took").isNotNull(), F.concat("passes", F.array(here).cast(PASS))).otherwise(F.col("passes"))
        more = F.col("took").isNotNull() & F.col("last").isNotNull() & (left > 0)
        state = store.written(state.join(told(found), "pattern", "left").select("pattern", left.alias("gap"), done.alias("passes"), more.alias("going")), "passes")
    return state.select("pattern", "passes")


def _plan_by_flow(patterns: dict[str, tuple[list, int]], weights: tuple, share: float, most: int) -> list[tuple]:
    sizes: dict = defaultdict(int)
    for names, n in patterns.values():
        for s in names:
            sizes[s] += n
    targets = quotas(sizes, weights, share, most)
    given = {p: sum(x.values()) for p, x in route(patterns, targets, most).items()}
    return [(p, sizes[m[0]] if m else 0, float(targets[m[0]]) if m else 0.0, given[p] // n if n else 0, given[p] % n if n else 0) for p, (m, n) in patterns.items()]


def _plan_by_tables(patterns: DataFrame, weights: tuple, share: float, most: int) -> DataFrame:
    """The same for any number of patterns of one source, by aggregates."""
    spark = patterns.sparkSession
    one = patterns.select("pattern", F.col("members")[0].alias("source"), "size", (F.size("members") == 0).alias("none"))
    own = one.filter("not none").repartitionByRange(store.width(one, spark), F.col("source").asc_nulls_last()).sortWithinPartitions(F.col("source").asc_nulls_last())
    inner = F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))
    placed = store.written(own.select("pattern", "size", F.spark_partition_id().alias("part"), inner.alias("place")), "sources")
    counts = sorted((r["part"], r["count"]) for r in placed.groupBy("part").count().collect())  # one row a partition
    firsts = list(zip((p for p, _ in counts), accumulate((n for _, n in counts), initial=0), strict=False))
    order = F.broadcast(spark.createDataFrame(firsts, "part int, first long"))
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.pmod(F.col("first") + F.col("place"), F.lit(len(weights))) + 1).cast("int"))
    table = store.written(placed.join(order, "part").select("pattern", "size", weight.alias("weight")), "weights")
    total, heavy = table.agg(F.sum("size"), F.sum("weight")).first()
    level, full = share * (total or 0) / (heavy or 1), -1
    while True:
        above = F.col("weight") * level > F.col("size") * most
        held, open_, n = table.agg(F.sum(F.when(above, F.col("size") * most)), F.sum(F.when(~above, F.col("weight"))), F.count_if(above)).first()
        if n == full or not open_:
            break
        level, full = (share * total - (held or 0)) / open_, n
    target = F.when(above, (F.col("size") * most).cast("double")).otherwise(F.col("weight") * level)
    give = F.least(F.rint(target).cast("long"), F.col("size") * most)
    some = F.col("size") > 0
    planned = table.select("pattern", F.col("size").alias("source_size"), target.alias("target"), F.when(some, F.floor(give / F.col("size"))).otherwise(0).cast("long").alias("whole"), F.when(some, give % F.col("size")).otherwise(0).cast("long").alias("rest"))
    zero = F.lit(0).cast("long")
    return planned.unionByName(one.filter("none").select("pattern", zero.alias("source_size"), F.lit(0.0).alias("target"), zero.alias("whole"), zero.alias("rest")))


def mix(docs: DataFrame, members: Column | None = None, weights: tuple[float, ...] = (5, 2, 1), share: float = 1.0, most: int = 3, seed: int = 42) -> DataFrame:
    """Every document with size, source_size, target (both of its first source) and taken tokens.

    members: an array of the sources a document belongs to; by default its one source. doc_id may
    be a struct.
    """
    spark = docs.sparkSession
    own = F.array_sort(F.array_distinct(members)) if members is not None else F.array("source")
    key = F.xxhash64(F.lit(seed), F.col("doc_id"), F.xxhash64("text"))
    rows = store.written(docs.select(store.identity(docs, "doc_id"), own.alias("members"), size_of(F.col("text")).alias("size"), key.alias("order")).withColumn("pattern", F.coalesce(F.to_json("members"), F.lit("[]"))).withColumns({"piece": F.shiftrightunsigned(F.col("order"), 65 - RANGES.bit_length()).cast("int"), "row": F.monotonically_increasing_id()}), "sizes")
    patterns = store.written(rows.groupBy("pattern").agg(F.first("members").alias("members"), F.sum("size").alias("size")), "patterns")
    few = patterns.count() <= MOST_PATTERNS
    told = F.broadcast if few else (lambda df: df)  # at most MOST_PATTERNS rows
    if few:
        summed = {r["pattern"]: (list(r["members"] or []), r["size"]) for r in patterns.collect()}
        plan = spark.createDataFrame(_plan_by_flow(summed, weights, share, most), "pattern string, source_size long, target double, whole long, rest long")
    elif patterns.filter(F.size("members") > 1).isEmpty():
        plan = _plan_by_tables(patterns, weights, share, most)
    else:
        raise ValueError(f"more than {MOST_PATTERNS} membership patterns of sources that overlap")
    plan = store.written(plan, "plan")
    chosen = rows.join(told(plan), "pattern").join(told(_passes(rows, plan, told)), "pattern")
    chosen = chosen.withColumn("extra", _taken().cast("long"))
    copies = F.least(F.col("whole") + F.col("extra"), F.lit(most))
    return chosen.select("doc_id", "size", "source_size", "target", (F.col("size") * copies).alias("taken"), copies.alias("copies"))
