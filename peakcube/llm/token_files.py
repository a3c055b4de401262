"""Token-ID output: flat unsigned files with 64-bit document offsets, read back memory-mapped.

Documents are range-partitioned by id, so partition order is document order. Each task writes
three flat little-endian files: ids (unsigned 16-bit where the vocabulary allows, else 32-bit),
the documents' 64-bit offsets within the part, and their 64-bit doc ids. A manifest with one row
a part holds counts; prefix sums over it give each part's base in the whole corpus.

Nulls: a null text encodes as empty; null doc_ids come first. Equal doc_ids are ordered by text.
An empty table gives no files and no rows. Other columns of the input are ignored.
"""

from __future__ import annotations

import os
import unicodedata
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import store, textkit

#: Words, and words less case and ending, that a worker remembers; beyond it, it keeps those of the last texts (results do not depend on it).
REMEMBERED = 500_000
PIECE = 8 << 20
#: How the vocabulary marks a token that closes a word; ASCII punctuation, and how much of it may be split off.
WORD_END = "</w>"
ENDING = 4
PUNCTUATION = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
RESULT = "doc_id long, start long, n_tokens long, ids_crc32 long"


@lru_cache(maxsize=1 << 16)
def stays(c: str) -> bool:
    """Whether a character is a letter or a digit, and ends in one when composed and lower-cased.

    Judged by the oldest character table at hand, so that any tokenizer's own table agrees.
    """
    last = unicodedata.normalize("NFC", c).lower()[-1:]
    return all(x != "" and unicodedata.ucd_3_2_0.category(x)[0] in "LN" for x in (c, last))


class WordEncoder:
    """Encodes texts word by word, each distinct word once, in Arrow arrays of words and of their ids.

    Exact for tokenizers whose pre-tokenizer never joins text across ASCII white space and drops
    it, ends a token between letters or digits and ASCII punctuation, and folds ASCII case, as the
    lower-casing word-end BPE vocabulary does; others must use whole_texts=True. Punctuation is
    split off only behind a character that is still a letter or a digit when normalised.
    """

    def __init__(self, path: str, end_id: int, whole_texts: bool = False):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        size = self.model.get_vocab_size()
        self.dtype = np.dtype("<u2" if max(size, end_id + 1) <= 1 << 16 else "<u4")
        self.end, self.whole = np.array([end_id], self.dtype).tobytes(), whole_texts
        self.words, self.ids = pa.array([], pa.string()), pa.array([], pa.binary())
        self.cores, self.core_ids = self.words, self.ids  # of words less case and ending, apart: each look-up hashes one list alone
        self.closes = np.fromiter(((self.model.id_to_token(i) or "").endswith(WORD_END) for i in range(size)), bool, size)

    def _each(self, texts: pa.Array) -> pa.Array:
        return pa.array([np.array(x.ids, self.dtype).tobytes() for x in self.model.encode_batch_fast(texts.to_pylist(), add_special_tokens=False)], pa.binary())

    def _letters(self, words: pa.Array) -> pa.Array:
        """Ids of words of letters alone: joined, and cut where a token closes a word."""
        joined = " ".join(words.to_pylist())
        ids = np.array(self.model.encode(joined, add_special_tokens=False).ids, self.dtype)
        ends = np.flatnonzero(self.closes[ids]) + 1
        if len(ends) != len(words):
            return self._each(words)
        offsets = (np.append(0, ends) * self.dtype.itemsize).astype(np.int32)
        return pa.Array.from_buffers(pa.binary(), len(words), [None, pa.py_buffer(offsets), pa.py_buffer(ids.tobytes())])

    def _new(self, words: pa.Array) -> tuple[pa.Array, pa.Array]:
        """(order, ids): ids of distinct words in some order."""
        plain = pc.utf8_is_alpha(words)
        letters, other = words.filter(plain), words.filter(pc.invert(plain))
        parts = [self._letters(letters.slice(lo, 4096)) for lo in range(0, len(letters), 4096)]
        return pa.concat_arrays([letters, other]), pa.concat_arrays([*parts, self._each(other)])

    def _missing(self, words: pa.Array) -> pa.Array:
        """Ids of words not remembered: case and a short ending of punctuation are split off first."""
        cores = pc.ascii_rtrim(words, characters=PUNCTUATION)
        body, at = textkit.spans(words)
        length = pc.binary_length(cores).to_numpy().astype(np.int64)
        tail = np.diff(at) - length
        plain = pc.and_(pc.string_is_ascii(words), pc.invert(pc.match_substring(words, "<")))
        ends = pc.utf8_slice_codeunits(cores, -1).dictionary_encode()
        stay = pa.array([stays(c) for c in ends.dictionary.to_pylist()], pa.bool_()).take(ends.indices)
        simple = pc.and_(stay, pc.or_(plain, pc.utf8_is_alpha(cores)))
        cut = (length > 0) & (tail <= ENDING) & simple.to_numpy(zero_copy_only=False)
        coded = pc.if_else(pa.array(cut), pc.if_else(plain, pc.ascii_lower(cores), cores), words).dictionary_encode()
        at_known = pc.index_in(coded.dictionary, self.cores)
        order, made = self._new(coded.dictionary.filter(pc.is_null(at_known)))
        place = pc.coalesce(at_known, pc.add(pc.index_in(coded.dictionary, order), len(self.cores)))
        own = pa.concat_arrays([self.core_ids, made]).take(place)
        more = len(self.cores) + len(order) > REMEMBERED
        self.cores, self.core_ids = (coded.dictionary, own) if more else (pa.concat_arrays([self.cores, order]), pa.concat_arrays([self.core_ids, made]))
        ids = own.take(coded.indices)
        tail = np.where(cut, tail, 0)
        packed = np.zeros(len(tail), np.int64)
        for k in range(ENDING):
            more = tail > k
            packed[more] = packed[more] << 8 | body[at[1:][more] - tail[more] + k]
        endings, which = np.unique(packed, return_inverse=True)
        texts = pa.array([int(x).to_bytes((int(x).bit_length() + 7) // 8, "big").decode() for x in endings], pa.string())
        return pc.binary_join_element_wise(ids, self._each(texts).take(pa.array(which)), b"")

    def _distinct(self, words: pa.Array) -> pa.Array:
        """Ids of distinct words, remembering them."""
        known = pc.index_in(words, self.words)
        absent = words.filter(pc.is_null(known))
        if len(absent):
            made = self._missing(absent)
            place = pc.coalesce(known, pc.add(pc.index_in(words, absent), len(self.words)))
            ids = pa.concat_arrays([self.ids, made]).take(place)
            self.words, self.ids = (words, ids) if len(self.words) + len(absent) > REMEMBERED else (pa.concat_arrays([self.words, absent]), pa.concat_arrays([self.ids, made]))
            return ids
        return self.ids.take(known)

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids with end ids, and each text's bounds in them."""
        if self.whole:
            parts, codes, bounds = self._each(pc.fill_null(texts, "")), np.arange(len(texts), dtype=np.int32), np.arange(len(texts) + 1)
        else:
            words, bounds = textkit.words(texts)
            coded = words.dictionary_encode()
            parts, codes = self._distinct(coded.dictionary.cast(pa.string())), coded.indices.to_numpy()
        parts = pa.concat_arrays([parts, pa.array([self.end], pa.binary())])
        codes = np.insert(codes, bounds[1:], len(parts) - 1)
        every = parts.take(pa.array(codes))
        body, at = textkit.spans(every)
        return body.view(self.dtype), at[bounds + np.arange(len(bounds))] // self.dtype.itemsize


@lru_cache(maxsize=2)
def encoder_for(path: str, end_id: int, whole_texts: bool) -> WordEncoder:
    """The worker's encoder, kept from task to task."""
    return WordEncoder(path, end_id, whole_texts)


def _open(path: str, mode: str):
    from pyarrow import fs

    system, inner = fs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (fs.LocalFileSystem(), path)
    if mode == "w":
        system.create_dir(os.path.dirname(inner), recursive=True)
    return system, inner


class _Part:
    """A file that appears whole, by a rename: a repeated task leaves the same one."""

    def __init__(self, path: str):
        self.system, self.inner = _open(path, "w")
        self.temporary = f"{self.inner}.{uuid.uuid4().hex}"
        self.stream = self.system.open_output_stream(self.temporary)

    def add(self, data: np.ndarray) -> None:
        if len(data):
            self.stream.write(memoryview(np.ascontiguousarray(data)).cast("B"))

    def close(self) -> None:
        self.stream.close()
        self.system.move(self.temporary, self.inner)


def _get(path: str, dtype: str) -> np.ndarray:
    """Memory-mapped where the folder is mounted, read otherwise."""
    from pyarrow import fs

    system, inner = _open(path, "r")
    if isinstance(system, fs.LocalFileSystem):
        return np.memmap(inner, dtype, "r") if os.path.getsize(inner) else np.zeros(0, dtype)
    with system.open_input_file(inner) as f:
        return np.frombuffer(f.read(), dtype)


def write(docs: DataFrame, folder: str, tokenizer: str, end_id: int = 1, whole_texts: bool = False, copies: str | None = None) -> list[dict]:
    """Write docs' ids under folder; returns the manifest, with each part's base, in part order.

    copies: a column of how often to repeat each document, if any (0 leaves it out).
    The manifest has one row a partition, so its size does not follow the documents.
    """
    spark = docs.sparkSession
    store.prepare(spark)
    repeat = F.col(copies).cast("long") if copies else F.lit(1).cast("long")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), repeat.alias("copies"))
    dealt = rows.repartitionByRange(store.width(docs, spark), "doc_id").sortWithinPartitions("doc_id", "text")

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        files, tokens, count, nulls = [], 0, 0, 0
        for batch in batches:
            encoder = encoder_for(tokenizer, end_id, whole_texts)
            if not files:
                files = [_Part(f"{folder}/part-{part:06d}.{kind}") for kind in ("ids", "off", "doc")]
                files[1].add(np.zeros(1, "<u8"))
            for first, piece in textkit.pieces(batch.column(1), PIECE):
                own, at = encoder.encode(piece)
                names = batch.column(0).slice(first, len(piece))
                times = batch.column(2).slice(first, len(piece)).to_numpy(zero_copy_only=False)
                lens = np.diff(at)
                if (times != 1).any():
                    who = np.repeat(np.arange(len(lens)), times)
                    own = np.concatenate([own[:0], *(own[at[i] : at[i + 1]] for i in who)])
                    lens, names = lens[who], names.take(pa.array(who))
                files[0].add(own)
                files[1].add((tokens + np.cumsum(lens)).astype("<u8"))
                files[2].add(names.fill_null(0).to_numpy(zero_copy_only=False).astype("<i8"))
                tokens, count, nulls = tokens + int(lens.sum()), count + len(lens), nulls + names.null_count
        for f in files:
            f.close()
        if files:
            yield pa.RecordBatch.from_pydict({"part": [part], "n_docs": [count], "n_tokens": [tokens], "n_nulls": [nulls], "width": [encoder.dtype.itemsize]})

    rows = sorted((r.asDict() for r in dealt.mapInArrow(task, "part long, n_docs long, n_tokens long, n_nulls long, width long").collect()), key=lambda r: r["part"])
    for r, base in zip(rows, accumulate((r["n_tokens"] for r in rows), initial=0), strict=False):
        r["base"] = base
    return rows


def read(spark: SparkSession, folder: str, manifest: list[dict]) -> DataFrame:
    """One row a stored document: doc_id, start in the corpus, n_tokens, ids_crc32 of 32-bit ids."""
    store.prepare(spark)
    if not manifest:
        return spark.createDataFrame([], RESULT)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in batch.column(0).to_pylist():
                m = manifest[i]
                stem = f"{folder}/part-{m['part']:06d}"
                ids, at, docs = _get(f"{stem}.ids", f"<u{m['width']}"), _get(f"{stem}.off", "<u8").astype(np.int64), _get(f"{stem}.doc", "<i8")
                for lo in range(0, len(docs), 20_000):
                    hi = min(lo + 20_000, len(docs))
                    sums = [zlib.crc32(ids[at[j] : at[j + 1]].astype("<u4").tobytes()) for j in range(lo, hi)]
                    yield pa.RecordBatch.from_arrays([
                        pa.array(docs[lo:hi], mask=np.arange(lo, hi) < m["n_nulls"]), pa.array(at[lo:hi] + m["base"]), pa.array(np.diff(at[lo : hi + 1])), pa.array(sums, pa.int64()),
                    ], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return spark.range(0, len(manifest), 1, len(manifest)).mapInArrow(task, RESULT)


def token_output(docs: DataFrame, tokenizer: str, end_id: int = 1, copies: str | None = None) -> DataFrame:
    """Write to a new folder under the shared one and read the files back."""
    folder = store.fresh(docs.sparkSession, "tokens")
    return read(docs.sparkSession, folder, write(docs, folder, tokenizer, end_id, copies=copies))
