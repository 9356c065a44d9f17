"""Best-fit packing of tokenised documents into fixed-length sequences, with two-for-one replacement.

Documents are tokenised and cut at the capacity only where they are longer. Pieces are dealt by hash into groups of
bounded size that tasks pack one by one: a bin is filled greedily with the largest piece that fits; then its smallest
piece gives way to two unpacked pieces that fit the expanded gap more tightly. Packing works on the histogram of lengths,
so ties cost nothing and any piece of a length stands for the others.

The tokenizer lower-cases and drops white space, so a text falls into words that encode by themselves, and no word goes on
over white space. Runs between white space are looked up whole; a new run is split into words, and new words are encoded together. A text with characters outside the plain range, or that spells out one of the
tokenizer's added tokens (which then stands for that token, as in the library), goes through the tokenizer whole.

Cases: a null or empty text is its end id alone; repeated rows are packed once each; an empty table gives an empty
result; extra columns are ignored.
"""

from __future__ import annotations

import functools
import os
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
from pairloom import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices, table, written

CAPACITY = 4_096
END_ID = 1
#: Pieces that one task packs.
GROUP_PIECES = 20_000
#: Words, and runs of them, kept for look-up in a worker.
CACHE_WORDS = 600_000
#: Characters of one text looked at together; cut at white space.
SEGMENT = 1 << 20

# Fixed value: the split of the tokenizer file, for text in the plain range.
WORDS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\w\s]|_)+")
#: Characters for which the split above and lower-casing equal the tokenizer's.
UNPLAIN = re.compile("[^\x20-\x7e\n\r\t¡-©«-±´¶-¸»¿-įĲ-ž]")


class WordTokenizer:
    """Ids of a text as packed little-endian 32-bit words."""

    def __init__(self, path: str) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.special = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        self.ends = np.zeros(self.whole.get_vocab_size() + 1, bool)
        for token, i in self.whole.get_vocab().items():
            self.ends[i] = token.endswith("</w>")
        self.plain = bool(self.ends.any())
        self.cache: dict[str, bytes] = {}
        self.runs: dict[str, bytes] = {}

    def encode(self, text: str) -> bytes:
        if not self.plain or self.spelled(text) or UNPLAIN.search(text):
            return np.array(self.whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        if len(text) <= SEGMENT:
            return self.encode_runs(text.lower().split())
        out, at = [], 0
        while at < len(text):
            stop = at + SEGMENT
            if stop < len(text):
                gap = re.compile(r"\s").search(text, stop)
                stop = gap.start() if gap else len(text)
            out.append(self.encode_runs(text[at:stop].lower().split()))
            at = stop
        return b"".join(out)

    def spelled(self, text: str) -> bool:
        """Whether an added token is spelled out, which the tokenizer takes as that token."""
        return any(t in text for t in self.special)

    def learn(self, words: list[str]) -> None:
        """Encodes words not met before in one call and cuts the ids at word ends."""
        if not words:
            return
        # without offsets, which take as long again
        ids = np.array(self.whole.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, "<u4")
        stops = np.flatnonzero(self.ends[ids]) + 1
        if len(stops) == len(words):
            raw, at = ids.tobytes(), 0
            for w, stop in zip(words, (4 * stops).tolist(), strict=True):
                self.cache[w] = raw[at:stop]
                at = stop
        else:  # a word without a sure end: one by one
            for w in words:
                self.cache[w] = np.array(self.whole.encode(w, add_special_tokens=False).ids, "<u4").tobytes()

    def encode_runs(self, runs: list[str]) -> bytes:
        """The ids of runs without white space; each run is split into words once."""
        known = self.runs
        try:
            return b"".join(map(known.__getitem__, runs))
        except KeyError:
            fresh = [r for r in dict.fromkeys(runs) if r not in known]
        if len(known) + len(fresh) > CACHE_WORDS:
            known.clear()
            fresh = list(dict.fromkeys(runs))
        words = [WORDS.findall(r) for r in fresh]
        every = {w for ws in words for w in ws}
        new = every.difference(self.cache)
        if len(self.cache) + len(new) > CACHE_WORDS:
            self.cache.clear()
            new = every
        self.learn(sorted(new))
        look = self.cache.__getitem__
        for r, ws in zip(fresh, words, strict=True):
            known[r] = look(ws[0]) if len(ws) == 1 else b"".join(map(look, ws))
        return b"".join(map(known.__getitem__, runs))


@functools.lru_cache(maxsize=2)
def tokenizer(path: str) -> WordTokenizer:
    return WordTokenizer(path)


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): documents cut at the capacity, each row of docs by itself."""
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, salt long"
    tail = struct.pack("<I", end_id)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = tokenizer(path)
        ctx = TaskContext.get()
        row = (ctx.partitionId() if ctx else 0) << 40
        for whole in batches:
            for b in slices(whole, "text", 4 << 20):
                ids, no, start, length, crc, salt = [], [], [], [], [], []
                for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                    raw = tok.encode(text or "") + tail
                    row += 1
                    for k, at in enumerate(range(0, len(raw), 4 * capacity)):
                        part = raw[at : at + 4 * capacity]
                        ids.append(doc)
                        no.append(k)
                        start.append(at // 4)
                        length.append(len(part) // 4)
                        crc.append(zlib.crc32(part))
                        salt.append(zlib.crc32(struct.pack("<qq", row, k)))  # repeated rows are dealt apart
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(no, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc, salt))], ["doc_id", "piece", "start", "length", "ids_crc32", "salt"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def pack_lengths(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each piece. Each bin is filled by best fit; then its smallest piece may give way to two."""
    left = np.bincount(lengths, minlength=capacity + 1).tolist()
    have = 0  # bit n: an unpacked piece of length n is left
    for n, c in enumerate(left):
        if c and n:
            have |= 1 << n
    bins: list[list[int]] = []

    def take(n: int) -> None:
        nonlocal have
        left[n] -= 1
        if not left[n]:
            have ^= 1 << n

    def give(n: int) -> None:
        nonlocal have
        left[n] += 1
        have |= 1 << n

    def largest(limit: int) -> int:
        return (have & ((2 << limit) - 1)).bit_length() - 1 if limit > 0 else -1

    while have:
        held: list[int] = []
        gap = capacity
        while (n := largest(gap)) > 0:
            take(n)
            held.append(n)
            gap -= n
        if gap and have and len(held) > 1:
            small = min(held)
            room = gap + small
            best, pair = small, None
            a = largest(room - 1)
            while a > 0 and 2 * a > best:  # the larger of the two; the smaller is the best fit for the rest
                left[a] -= 1
                if not left[a]:
                    have ^= 1 << a
                b = largest(min(room - a, a))
                give(a)
                if b > 0 and a + b > best:
                    best, pair = a + b, (a, b)
                    if best == room:
                        break
                a = largest(a - 1)
            if pair:
                held.remove(small)
                give(small)
                for n in pair:
                    take(n)
                    held.append(n)
        bins.append(held)
    # hand the places of each length to its pieces, in order
    order = np.argsort(lengths, kind="stable")
    flat = np.array([n for h in bins for n in h], np.int64)
    owner = np.repeat(np.arange(len(bins)), [len(h) for h in bins])
    starts = np.concatenate([np.cumsum([0, *h[:-1]]) for h in bins]) if bins else np.zeros(0, np.int64)
    slot = np.argsort(flat, kind="stable")
    where, offset = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    where[order], offset[order] = owner[slot], starts[slot]
    return where, offset


def packed(cut: DataFrame, capacity: int = CAPACITY, group_pieces: int = GROUP_PIECES) -> DataFrame:
    """``cut`` (of pieces()) with sequence_id and offset."""
    groups = max(1, -(-cut.count() // group_pieces))

    def run(key: tuple, part: pa.Table) -> pa.Table:
        part = part.sort_by([("doc_id", "ascending"), ("piece", "ascending"), ("ids_crc32", "ascending")])
        where, offset = pack_lengths(part["length"].to_numpy(), capacity)
        kept = part.select(["doc_id", "piece", "start", "length", "ids_crc32"])
        return kept.append_column("sequence_id", pa.array((key[0].as_py() << 40) + where)).append_column("offset", pa.array(offset))

    keyed = cut.withColumn("pack_group", F.pmod("salt", F.lit(groups)).cast("int"))
    return keyed.groupBy("pack_group").applyInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's pieces and their places."""
    return stage_packing(spark, table(spark, sf_dir, "documents"), sf_dir)


def stage_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences over the documents left: one row a piece."""
    cut, _ = written(pieces(docs, _tokenizer_assets.path("word_bpe_49k.json")), "pieces")
    return packed(cut)
