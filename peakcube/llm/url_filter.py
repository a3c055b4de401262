"""URL filters: all host/path rules run at once as one bit-parallel Shift-And automaton.

Each rule becomes a glob over the canonical URL "." + host + path and a run of bits in multiword
masks: one bit for its start and one for each literal. A step over one byte is
((D << 1) & accepts[byte]) | (D & loops[byte]); a star keeps its bit alive on the bytes it may
take (no "/" within the host, any byte in the path). All URLs of a batch step together.

Nulls: a null url, or one without "://", has an empty host and path. Ties between rules of equal
length go to the smaller rule string, then to block. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import store

SLASH = 0x2F


@dataclass(frozen=True)
class Rule:
    """verdict is allow or block; host may hold * (within labels) and ?; path may hold * and ?."""

    verdict: str
    host: str
    path: str = "/"

    @property
    def text(self) -> str:
        return self.host + self.path


class Automaton:
    """Multiword Shift-And masks for a list of rules; size is bounded by the rules' total length."""

    def __init__(self, rules: list[Rule], literal_paths: bool = True):
        self.rules = rules
        items: list[list[tuple[str, int]]] = []
        for r in rules:
            glob = [("star", 0)]
            for area, part in ((0, b"." + r.host.encode()), (1, r.path.encode())):
                for c in part:
                    literal = area and literal_paths
                    glob.append(("star", area) if c == 0x2A and not literal else ("any", area) if c == 0x3F and not literal else ("byte", c))
            items.append([*glob, ("star", 1)])
        bits = sum(1 + sum(k != "star" for k, _ in g) for g in items)
        self.words = max(1, -(-bits // 64))
        accepts, loops = np.zeros((256, bits), bool), np.zeros((256, bits), bool)
        self.start, self.final, at = np.zeros(self.words, np.uint64), [], 0
        for g in items:
            self.start[at // 64] |= np.uint64(1 << at % 64)
            for kind, what in g:
                taken = np.ones(256, bool)
                if kind == "byte":
                    taken = np.arange(256) == what
                elif not what:
                    taken[SLASH] = False
                if kind == "star":
                    loops[:, at] |= taken
                else:
                    at += 1
                    accepts[:, at] |= taken
            self.final.append(at)
            at += 1
        self.accepts, self.loops = self._packed(accepts), self._packed(loops)

    def _packed(self, table: np.ndarray) -> np.ndarray:
        wide = np.zeros((256, self.words * 64), bool)
        wide[:, : table.shape[1]] = table
        return np.packbits(wide, axis=1, bitorder="little").view("<u8").astype(np.uint64)

    def run(self, canonical: list[bytes]) -> np.ndarray:
        """Which rules fit which canonical URLs (rows: URLs)."""
        lens = np.fromiter(map(len, canonical), np.int64, len(canonical))
        order = np.argsort(-lens, kind="stable")
        body = np.frombuffer(b"".join(canonical), np.uint8)
        first = (np.cumsum(lens) - lens)[order]
        state = np.tile(self.start, (len(canonical), 1))
        live, ordered = len(canonical), lens[order]
        for step in range(int(ordered[0]) if live else 0):
            live = int(np.searchsorted(-ordered[:live], -step, side="left"))
            now = state[:live]
            byte = body[first[:live] + step]
            moved = now << np.uint64(1)
            if self.words > 1:
                moved[:, 1:] |= now[:, :-1] >> np.uint64(63)
            state[:live] = (moved & self.accepts[byte]) | (now & self.loops[byte])
        out = np.empty((len(canonical), len(self.rules)), bool)
        for i, bit in enumerate(self.final):
            out[order, i] = (state[:, bit // 64] >> np.uint64(bit % 64) & np.uint64(1)).astype(bool)
        return out


UPPER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split(url: str | None) -> tuple[str, str]:
    """Host and path: see the module's notes on nulls."""
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    cut = min((i for i in map(rest.find, "?#") if i >= 0), default=len(rest))
    rest = rest[:cut]
    slash = rest.find("/")
    return (rest.translate(UPPER), "") if slash < 0 else (rest[:slash].translate(UPPER), rest[slash:])


def judge(pages: DataFrame, rules: list[Rule], default: str = "allow", key: str = "page_id", literal_paths: bool = True) -> DataFrame:
    """key, host, path, the longest fitting rule (null if none) and its verdict, for every row."""
    store.prepare(pages.sparkSession)
    ranked = sorted(rules, key=lambda r: (-len(r.text), r.text, r.verdict != "block"))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = Automaton(ranked, literal_paths)
        verdicts, texts = [*(r.verdict for r in ranked), default], [*(r.text for r in ranked), None]
        for batch in batches:
            parts = [split(x) for x in batch.column(1).to_pylist()]
            fits = machine.run([f".{h}{p}".encode() for h, p in parts]) if ranked else np.zeros((len(parts), 0), bool)
            best = np.where(fits.any(axis=1), fits.argmax(axis=1), len(ranked)) if ranked else np.zeros(len(parts), int)
            yield pa.RecordBatch.from_arrays([
                batch.column(0), pa.array([h for h, _ in parts], pa.string()), pa.array([p for _, p in parts], pa.string()), pa.array([texts[i] for i in best], pa.string()), pa.array([verdicts[i] for i in best], pa.string()),
            ], [key, "host", "path", "rule", "verdict"])

    return pages.select(F.col(key).cast("long").alias(key), "url").mapInArrow(task, f"{key} long, host string, path string, rule string, verdict string")
