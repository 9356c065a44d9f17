"""Fuzzy line deduplication: one line of each component of near-equal lines stays in the corpus.

Lines are compared without outer and repeated white space. Equal lines are one class (128-bit hash). Distinct lines get
a one-permutation MinHash signature over their character shingles, cut into bands; lines that share a band are
candidates, and candidates are linked where the exact Jaccard similarity of their shingle sets is at least the
threshold. Distributed union-find joins the links; of each component the line of smallest (doc_id, line number) stays.

Texts of candidates are fetched in a second pass over the documents, behind a bitmap of fixed size; keys with the
same smallest line form one group, in which a breadth-first search reaches each line once, so no list of all pairs arises.
Large groups are split into chunks that meet one another.

A changed character in mid-line changes five shingles: 0.8 is reached from 49 characters on, in shorter lines near the
ends only. A changed word needs more.

Cases: blank lines always stay; null texts stay null; a document all of whose lines go has an empty text; rows without
doc_id stay as they are; repeated rows of one doc_id and text count as one document, rows that clash in doc_id are told
apart by their text and lose only their own lines; an empty table gives an empty result; extra columns are kept.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .common import drop_path, free_name, quoted, run_bounds, slices, sorted_runs, table, with_length, written
from .components import connected_components

SHINGLE = 5
THRESHOLD = 0.8
BANDS = 14
ROWS = 5
#: Hashes of lines that a task remembers, to send a line's bands once.
SEEN = 200_000
#: Bits of a band key that choose its bucket, and bits of it that are kept beside. Lines whose keys differ in other bits
#: only are candidates as well, which the exact comparison settles.
BUCKET_BITS = 12
KEY_BITS = 32
#: Band keys that a task packs together, and those of a bucket beyond which Spark sorts them in rows of one, as a task no longer holds them.
PACK = 1 << 19
HOT_BUCKET = 1 << 21
#: Bits of the map of candidate lines (a fixed number of bytes on the driver and in each worker).
MAP_BITS = 1 << 25
#: Characters signed together, which bounds a worker's memory.
STEP = 1 << 16
#: Buckets of the shingle histograms that rule out pairs before their sets are compared; a power of two.
BUCKETS = 256
#: Rows whose histograms are worked on together, which keeps them in the processor's cache.
BLOCK = 256
#: Pairs of rows in a run up to which all bounds are taken at once; larger runs are searched row by row.
SMALL_RUN = 1_024
#: Lines of a group beyond which it is split, and salts that its lines are dealt over.
HOT_GROUP = 4_000
SALTS = 16
#: Bits that hold a line's number beside its shingles' hashes while those are sorted; the other bits are the hash.
OWN_BITS = 12
EMPTY = np.uint32(0xFFFFFFFF)
#: Random bins that an empty bin asks before its neighbours.
RANDOM_LENDERS = 6
#: White space other than a blank or the end of a line.
ODD_SPACE = tuple(c for c in map(chr, range(0x3001)) if c.isspace() and c not in " \n")


def normal(line: str) -> str:
    return " ".join(line.split())


def line_digest(line: str) -> bytes:
    return xxhash.xxh3_128_digest(line.encode("utf-8", "surrogatepass"))


def halves(digests: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Both halves of 128-bit digests as signed longs."""
    both = np.frombuffer(b"".join(digests), ">i8").reshape(-1, 2).astype(np.int64)
    return both[:, 0], both[:, 1]


def signatures(lines: list[str], k: int = SHINGLE, width: int = 40) -> np.ndarray:
    """(lines, width) minima of one hash a shingle, dealt over ``width`` bins; worked on in pieces of about STEP characters."""
    out = [piece_signatures(lines[a:b], k, width) for a, b in pieces(lines)]
    return np.concatenate(out) if out else np.zeros((0, width), np.uint32)


def shingle_hashes(lines: list[str], k: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, line) of every k-character piece of every line; a shorter line is padded to one piece."""
    text = "".join([s if len(s) >= k else s.ljust(k, "\x00") for s in lines])
    size = np.array([max(len(s), k) for s in lines], np.int64)
    h = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    h += np.uint64(1)
    p, step = 0x9E3779B97F4A7C15, 1
    while step < k:  # doubles the piece that a value covers
        take = min(step, k - step)
        # a piece of step + take characters from two overlapping ones keeps positions apart by the multiplier
        first = h[: len(h) - take] * np.uint64(p)
        first += h[take:]
        h = first
        h ^= h >> np.uint64(31)
        p = (p * 0xBF58476D1CE4E5B9 | 1) & 0xFFFFFFFFFFFFFFFF
        step += take
    own = np.repeat(np.arange(len(lines)), size - (k - 1))
    ends = np.cumsum(size)[:-1]
    if len(ends):  # pieces that go on in the next line
        ok = np.ones(len(h), bool)
        for i in range(1, k):
            ok[ends - i] = False
        h = h[ok]
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h, own


def pieces(lines: list[str]) -> Iterator[tuple[int, int]]:
    """Bounds of pieces of about STEP characters; a longer line stands alone."""
    ends = np.cumsum([len(s) for s in lines])
    at = 0
    while at < len(lines):
        stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + STEP)))
        yield at, stop
        at = stop


def digests(lines: list[str], k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(flat, bounds): the distinct shingles of each line as sorted 52-bit hashes, those of line i at bounds[i]:bounds[i + 1]."""
    parts, counts = [], [np.zeros(1, np.int64)]
    low = np.uint64(64 - OWN_BITS)
    for a, b in pieces(lines):
        for c in range(a, b, 1 << OWN_BITS):
            d = min(b, c + (1 << OWN_BITS))
            h, own = shingle_hashes(lines[c:d], k)
            key = own.view(np.uint64)
            key <<= low
            h >>= np.uint64(OWN_BITS)
            key |= h
            key.sort()
            new = np.ones(len(key), bool)
            np.not_equal(key[1:], key[:-1], out=new[1:])
            key = key[new]
            counts.append(np.diff(np.searchsorted(key, np.arange(d - c, dtype=np.uint64) << low), append=len(key)))
            parts.append(key & ((np.uint64(1) << low) - np.uint64(1)))
    return np.concatenate(parts) if parts else np.zeros(0, np.uint64), np.cumsum(np.concatenate(counts))


def histograms(flat: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(lines, BUCKETS) shingles of each line by bucket; the sum of the smaller counts of two lines bounds what they share."""
    n = len(bounds) - 1
    out = np.empty((n, BUCKETS), np.int32)
    for a in range(0, n, BLOCK):
        b = min(n, a + BLOCK)
        own = np.repeat(np.arange(0, (b - a) * BUCKETS, BUCKETS), np.diff(bounds[a : b + 1]))
        own += (flat[bounds[a] : bounds[b]] & np.uint64(BUCKETS - 1)).view(np.int64)
        out[a:b] = np.bincount(own, minlength=(b - a) * BUCKETS).reshape(b - a, BUCKETS)
    return out


def piece_signatures(lines: list[str], k: int, width: int) -> np.ndarray:
    """Signatures of a few lines; an empty bin borrows from other bins, drawn at random but alike for all lines, and at last from its neighbours in turn.

    The bins of short lines are mostly borrowed; drawn like this, the rows of a band seldom repeat one another.
    """
    h, own = shingle_hashes(lines, k)
    bins = h >> np.uint64(32)
    bins *= np.uint64(width)
    bins >>= np.uint64(32)
    own *= width
    own += bins.view(np.int64)
    sig = np.full(len(lines) * width, EMPTY, np.uint32)
    h &= np.uint64(0xFFFFFFFE)
    np.minimum.at(sig, own, h.astype(np.uint32))
    sig = sig.reshape(len(lines), width)
    part = np.flatnonzero((sig == EMPTY).any(axis=1))
    full, out = sig[part], sig[part]
    for source in lenders(width):
        rows = np.flatnonzero((out == EMPTY).any(axis=1))
        if not len(rows):
            break
        some = out[rows]
        out[rows] = np.where(some == EMPTY, full[rows][:, source], some)
    sig[part] = out
    return sig


def lenders(width: int) -> Iterator[np.ndarray]:
    """The bins that each empty bin asks, one after the other."""
    yield from np.random.default_rng(11).integers(0, width, (RANDOM_LENDERS, width))
    for i in range(1, width):
        yield (np.arange(width) + i) % width


def band_keys(sig: np.ndarray, bands: int = BANDS) -> np.ndarray:
    """(lines, bands) 64-bit keys; the band's number is mixed in."""
    s = sig.reshape(len(sig), bands, -1).astype(np.uint64)
    h = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93), s.shape[:2]).copy()
    for j in range(s.shape[2]):
        h = (h ^ s[:, :, j]) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(32)
    return h.view(np.int64)


def tidy(text: str) -> bool:
    """Whether every line is its own normal form; told by a few searches in the whole text."""
    return not ("  " in text or " \n" in text or "\n " in text or text[0] == " " or text[-1] == " " or any(c in text for c in ODD_SPACE))


def split_lines(text: str) -> list[tuple[int, str]]:
    """(number, normal form) of the lines that are not blank."""
    lines = text.split("\n")
    if text and not tidy(text):
        lines = map(normal, lines)
    return [(i, s) for i, s in enumerate(lines) if s]


def text_mark(text: str) -> int:
    """31 bits that tell texts of rows with one doc_id apart; mark_column() is the same in Spark."""
    return zlib.crc32(text.encode("utf-8", "surrogatepass")) >> 1


def mark_column(text: str) -> F.Column:
    return F.shiftright(F.crc32(F.col(quoted(text)).cast("string").cast("binary")), 1).cast("int")


def packed(keys: np.ndarray, ids: np.ndarray) -> list[pa.Array]:
    """Four columns, a row for each bucket in use: its number, how many keys it holds, their kept bits and the ids of their lines."""
    u = keys.view(np.uint64)
    bucket = (u >> np.uint64(64 - BUCKET_BITS)).astype(np.uint16)
    order = np.argsort(bucket, kind="stable")
    kept = (u[order] >> np.uint64(64 - BUCKET_BITS - KEY_BITS)).astype(np.uint32)
    count = np.bincount(bucket, minlength=1 << BUCKET_BITS)
    used = np.flatnonzero(count)
    ends = np.r_[0, np.cumsum(count[used])]
    blobs = [pa.Array.from_buffers(pa.binary(), len(used), [None, pa.py_buffer((ends * x.itemsize).astype(np.int32)), pa.py_buffer(x)]) for x in (kept, ids[order])]
    return [pa.array(used, pa.int32()), pa.array(count[used], pa.int32()), *blobs]


def values(column: pa.ChunkedArray | pa.Array, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """(flat, bounds): the numbers in a binary column that has no nulls, those of row i at bounds[i]:bounds[i + 1]."""
    c = pa.concat_arrays(column.chunks) if isinstance(column, pa.ChunkedArray) else column
    at = np.frombuffer(c.buffers()[1], np.int32)[c.offset : c.offset + len(c) + 1]
    data = np.frombuffer(c.buffers()[2], np.uint8)[at[0] : at[-1]] if at[-1] > at[0] else np.zeros(0, np.uint8)
    return data.view(kind), (at - at[0]).astype(np.int64) // np.dtype(kind).itemsize


def hashed_lines(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, k: int = SHINGLE, pack: int = PACK) -> DataFrame:
    """(h1, h2, doc_id, mark, line_no): every line that is not blank; and (bucket, n, keys, ids): band keys of the lines at their first sight in a task, packed.

    The rows of either kind have nulls in the columns of the other.
    """
    names = ["h1", "h2", "doc_id", "mark", "line_no", "bucket", "n", "keys", "ids"]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary()]

    def packs(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        cols = packed(np.concatenate([x for x, _ in held]), np.concatenate([y for _, y in held]))
        return pa.RecordBatch.from_arrays([pa.nulls(len(cols[0]), t) for t in kinds[:5]] + cols, names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[bytes] = set()
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0
        for whole in batches:
            for b in slices(whole, "text", 2 << 20):
                raw, doc, mark, no, fresh, at = [], [], [], [], [], []
                for d, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                    if not t:
                        continue
                    found = split_lines(t)
                    for i, s in found:
                        h = line_digest(s)
                        if h not in seen:
                            if len(seen) >= SEEN:
                                seen.clear()
                            seen.add(h)
                            fresh.append(s)
                            at.append(len(raw))
                        raw.append(h)
                        no.append(i)
                    doc += [d] * len(found)
                    mark += [text_mark(t)] * len(found)
                if not raw:
                    continue
                h1, h2 = halves(raw)
                cols = [pa.array(x, t) for x, t in zip((h1, h2, doc, mark, no), kinds, strict=False)]
                yield pa.RecordBatch.from_arrays(cols + [pa.nulls(len(raw), t) for t in kinds[5:]], names)
                if fresh:
                    held.append((band_keys(signatures(fresh, k, bands * rows), bands).ravel(), np.repeat(h1[at], bands)))
                    size += len(held[-1][0])
                if size >= pack:
                    yield packs(held)
                    held, size = [], 0
        if held:
            yield packs(held)

    src = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return src.mapInArrow(run, "h1 long, h2 long, doc_id long, mark int, line_no int, bucket int, n int, keys binary, ids binary")


def shared_in(keys: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rep, id): the lines that share a key with another line, under the smallest id of the key."""
    both = np.sort((keys.astype(np.uint64) << np.uint64(32)) | np.arange(len(keys), dtype=np.uint64))
    key = both >> np.uint64(32)
    same = key[1:] == key[:-1]
    often = np.r_[same, False] | np.r_[False, same]
    key, ids = key[often], ids[(both[often] & np.uint64(0xFFFFFFFF)).view(np.int64)]
    if not len(key):
        return ids, ids
    start = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    low, high = np.minimum.reduceat(ids, start), np.maximum.reduceat(ids, start)
    size = np.diff(np.append(start, len(key)))
    more = np.repeat(low != high, size)  # the others are one line, sent by several tasks
    return np.repeat(low, size)[more], ids[more]


def sorted_keys(rows: DataFrame) -> DataFrame:
    """(rep, id), repeats included, of (key, id) rows, for any number of rows under one key: Spark sorts them, and a task passes over them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple[int, int, int, bool] | None = None  # key, id, the key's smallest id, whether that is all so far
        for b in batches:
            if not b.num_rows:
                continue
            key, ident = b.column(0).to_numpy(), b.column(1).to_numpy()
            new = np.ones(len(key), bool)
            new[1:] = (key[1:] != key[:-1]) | (ident[1:] != ident[:-1])
            if last is not None:
                new[0] = (key[0], ident[0]) != last[:2]
            key, ident = key[new], ident[new]
            if not len(key):
                continue
            start = np.ones(len(key), bool)
            start[1:] = key[1:] != key[:-1]
            second = ~start
            second[1:] &= start[:-1]
            if last is not None and key[0] == last[0]:  # the key goes on from the batch before
                start[0], second[0] = False, last[3]
                if len(key) > 1 and not start[1]:
                    second[1] = False
            at = np.maximum.accumulate(np.where(start, np.arange(len(key)), -1))
            rep = np.where(at >= 0, ident[at], last[2] if last is not None else 0)
            own = rep[second]
            more = ~start
            last = (int(key[-1]), int(ident[-1]), int(rep[-1]), bool(start[-1]))
            if more.any():
                yield pa.RecordBatch.from_arrays([pa.array(np.r_[own, rep[more]]), pa.array(np.r_[own, ident[more]])], ["rep", "id"])

    return rows.repartition("key").sortWithinPartitions("key", "id").mapInArrow(run, "rep long, id long")


def shared_keys(lines: DataFrame) -> DataFrame:
    """(rep, id): the lines that share a band key with another, under the smallest id of their key.

    Keys with the same smallest line fall together, so a group of near-equal lines is met once and not in every band.
    """
    return sorted_keys(lines.select(F.explode("keys").alias("key"), F.col("h1").alias("id"))).distinct()


def packed_keys(lines: DataFrame, hot: int = HOT_BUCKET) -> DataFrame:
    """(rep, id) as of shared_keys(), from the packed keys of hashed_lines().

    A task holds one bucket of keys at a time; those of buckets with more than ``hot`` keys are sorted by Spark.
    """
    bags = lines.where("bucket is not null").select("bucket", "n", "keys", "ids")
    large = [r[0] for r in bags.groupBy("bucket").agg(F.sum("n").alias("n")).where(F.col("n") > hot).select("bucket").collect()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in sorted_runs(batches, ["bucket"]):
            keys, at = values(t.column("keys"), np.uint32)
            ids, _ = values(t.column("ids"), np.int64)
            ends = at[run_bounds([t.column("bucket").to_numpy()])].tolist()
            found = [shared_in(keys[a:b], ids[a:b]) for a, b in zip(ends, ends[1:], strict=False)]
            rep, ident = (np.concatenate(c) for c in zip(*found, strict=True))
            order = np.lexsort((ident, rep))
            rep, ident = rep[order], ident[order]
            new = np.ones(len(rep), bool)
            new[1:] = (rep[1:] != rep[:-1]) | (ident[1:] != ident[:-1])
            if len(rep):
                yield pa.RecordBatch.from_arrays([pa.array(rep[new]), pa.array(ident[new])], ["rep", "id"])

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                keys, at = values(b.column(1), np.uint32)
                key = (np.repeat(b.column(0).to_numpy().astype(np.int64), np.diff(at)) << KEY_BITS) | keys.astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(values(b.column(2), np.int64)[0])], ["key", "id"])

    small = bags.where(~F.col("bucket").isin(large)) if large else bags
    met = small.select("bucket", "keys", "ids").repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, "rep long, id long")
    if large:
        met = met.unionByName(sorted_keys(bags.where(F.col("bucket").isin(large)).select("bucket", "keys", "ids").mapInArrow(unpack, "key long, id long")))
    return met.distinct()


def candidate_map(shared: DataFrame, bits: int = MAP_BITS) -> np.ndarray:
    """A bitmap of candidate ids, of a fixed number of bits whatever their count."""
    at = shared.select(F.pmod("id", F.lit(bits)).alias("bit")).select(F.bitmap_bucket_number("bit").alias("bucket"), F.bitmap_bit_position("bit").alias("place"))
    rows = at.groupBy("bucket").agg(F.bitmap_construct_agg("place").alias("map")).collect()
    out = np.zeros((bits // 32768 + 2, 4096), np.uint8)
    for r in rows:
        out[r[0]] = np.frombuffer(r[1], np.uint8)
    return out


def candidate_texts(docs: DataFrame, seen_map: np.ndarray, bits: int = MAP_BITS) -> DataFrame:
    """(id, line) of lines whose id is on the map; each task sends a line once."""
    shared_map = docs.sparkSession.sparkContext.broadcast(seen_map)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        on = shared_map.value
        sent: set[int] = set()
        for whole in batches:
            for b in slices(whole, "text", 2 << 20):
                lines = [s for t in b.column(0).to_pylist() if t for _, s in split_lines(t)]
                if not lines:
                    continue
                a, _ = halves(list(map(line_digest, lines)))
                bit = np.mod(a, bits)
                bucket, place = bitmap_place(bit)
                hit = (on[bucket, place >> 3] >> (place & 7)) & 1 == 1
                take, at = [], np.flatnonzero(hit)
                for i, h in zip(at.tolist(), a[at].tolist(), strict=True):
                    if h not in sent:
                        if len(sent) >= SEEN:
                            sent.clear()
                        sent.add(h)
                        take.append(i)
                if take:
                    yield pa.RecordBatch.from_arrays([pa.array(a[take]), pa.array([lines[i] for i in take], pa.string())], ["id", "line"])

    return docs.where("doc_id is not null").select(F.col("text").cast("string").alias("text")).mapInArrow(run, "id long, line string")


def bitmap_place(bit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bucket and position as Spark's bitmap functions number them, for values from 0."""
    bucket = np.where(bit > 0, 1 + (bit - 1) // 32768, 0)
    place = np.where(bit > 0, (bit - 1) % 32768, 0)
    return bucket, place


def at_most(mine: np.ndarray, others: np.ndarray) -> np.ndarray:
    """Upper bounds of the Jaccard similarity of lines, from histograms."""
    both = np.minimum(mine, others).sum(axis=-1)
    return both / np.maximum(mine.sum(axis=-1) + others.sum(axis=-1) - both, 1)


def similarity(x: np.ndarray, y: np.ndarray) -> float:
    """The Jaccard similarity of two sorted arrays of distinct hashes."""
    if len(x) > len(y):
        x, y = y, x
    at = np.searchsorted(y, x)
    at[at == len(y)] = 0
    both = int((y[at] == x).sum())
    return both / (len(x) + len(y) - both)


def near_enough(hist: np.ndarray, size: np.ndarray, x: np.ndarray, y: np.ndarray, threshold: float) -> np.ndarray:
    """Which of the pairs of rows (x, y) their histograms do not rule out; ``size`` holds the rows' numbers of shingles."""
    out = np.empty(len(x), bool)
    for c in range(0, len(x), BLOCK):
        i, j = x[c : c + BLOCK], y[c : c + BLOCK]
        both = np.minimum(hist[i], hist[j]).sum(axis=1)
        out[c : c + BLOCK] = both / np.maximum(size[i] + size[j] - both, 1) >= threshold
    return out


def link_lines(flat: np.ndarray, at: list[int], hist: np.ndarray, front: list[int], left: np.ndarray, threshold: float) -> tuple[list[int], list[int]]:
    """Edges, as row numbers, of a forest over the links of one group: a breadth-first search from ``front`` that reaches each row of ``left`` once.

    The shingles of row i are at ``at[i]:at[i + 1]``.
    """
    a: list[int] = []
    b: list[int] = []
    while len(left):
        if not front:
            front, left = [int(left[0])], left[1:]
        f = front.pop()
        mine = flat[at[f] : at[f + 1]]
        maybe = np.flatnonzero(at_most(hist[f], hist[left]) >= threshold)
        gone = [p for p, j in zip(maybe.tolist(), left[maybe].tolist(), strict=True) if similarity(mine, flat[at[j] : at[j + 1]]) >= threshold]
        if gone:
            new = left[gone].tolist()
            a += [f] * len(new)
            b += new
            front += new
            left = np.delete(left, gone)
    return a, b


def link_small(flat: np.ndarray, at: list[int], x: list[int], y: list[int], first: list[int], threshold: float) -> tuple[list[int], list[int]]:
    """Edges among the pairs (x, y) of rows that may be near; a pair that is joined already is not compared. ``first`` is the root of each row."""
    a: list[int] = []
    b: list[int] = []

    def root(i: int) -> int:
        while first[i] != i:
            first[i] = i = first[first[i]]
        return i

    for i, j in zip(x, y, strict=True):
        p, q = root(i), root(j)
        if p != q and similarity(flat[at[i] : at[i + 1]], flat[at[j] : at[j + 1]]) >= threshold:
            first[max(p, q)] = min(p, q)
            a.append(i)
            b.append(j)
    return a, b


def links_in_runs(starts: np.ndarray, flat: np.ndarray, bounds: np.ndarray, threshold: float) -> tuple[list[int], list[int]]:
    """Edges, as row numbers, inside runs of rows: all rows meet the first of their run at once; only runs that this leaves open are searched on."""
    hist, many = histograms(flat, bounds), np.diff(bounds)
    size = np.diff(starts)
    first = np.repeat(starts[:-1], size)
    rows = np.arange(len(first))
    ask = rows[rows != first]
    ask = ask[near_enough(hist, many, first[ask], ask, threshold)]
    at = bounds.tolist()
    near = [(f, j) for f, j in zip(first[ask].tolist(), ask.tolist(), strict=True) if similarity(flat[at[f] : at[f + 1]], flat[at[j] : at[j + 1]]) >= threshold]
    a, b = [f for f, _ in near], [j for _, j in near]
    met = np.zeros(len(first), bool)
    met[first] = True
    met[b] = True
    left = np.add.reduceat(~met, starts[:-1])
    small = (left > 0) & (size > 2) & (left * size <= SMALL_RUN)
    # each row that is open, in a small run, meets the rows of its run: those met but the first, and the open ones after it
    x = np.flatnonzero(~met & np.repeat(small, size))
    own = np.repeat(np.arange(len(size)), size)[x]
    y = np.arange(size[own].sum()) - np.repeat(np.cumsum(size[own]) - size[own], size[own]) + np.repeat(starts[own], size[own])
    x = np.repeat(x, size[own])
    keep = (y != first[y]) & (met[y] | (y > x))
    x, y = x[keep], y[keep]
    keep = near_enough(hist, many, x, y, threshold)
    edges = [link_small(flat, at, x[keep].tolist(), y[keep].tolist(), np.where(met, first, rows).tolist(), threshold)] if keep.any() else []
    for r in np.flatnonzero((left > 0) & (size > 2) & ~small).tolist():
        run = np.arange(starts[r], starts[r + 1])
        edges.append(link_lines(flat, at, hist, run[met[run]][1:].tolist(), run[~met[run]], threshold))
    for p, q in edges:
        a += p
        b += q
    return a, b


def groups(shared: DataFrame, once: DataFrame, threshold: float, k: int, hot: int, cut: Callable = digests) -> tuple[DataFrame, DataFrame | None]:
    """((rep, u, a, id, line) rows whose groups are searched one by one, (a, b) edges found on the way or None).

    A group over ``hot`` lines is split: its lines are first compared with its smallest line alone, wherever they are.
    Those that link to it are joined already; only pairs with a line that does not can add links, so chunks of these
    meet chunks of all lines of the group. No group is larger than about ``hot`` lines then, and no pair is lost.
    """
    size = shared.groupBy("rep").agg(F.count("*").alias("n")).where(F.col("n") > hot)
    whole = F.lit(-1)
    if not size.take(1):
        return shared.join(once, "id").select("rep", whole.alias("u"), whole.alias("a"), "id", "line"), None
    large, _ = written(size, "hot-groups")
    plain = shared.join(large, "rep", "left_anti").join(once, "id").select("rep", whole.alias("u"), whole.alias("a"), "id", "line")
    members, _ = written(shared.join(large, "rep").join(once, "id").select("rep", "n", "id", "line"), "hot-lines")
    salt = F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")
    first = members.where("id = rep").select("rep", F.col("line").alias("rep_line"), F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))

    def star(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rep, mine = None, np.zeros(0, np.uint64)
        for b in batches:
            near = []
            flat, bounds = cut(b.column(2).to_pylist(), k)
            for i, (r, rep_line) in enumerate(zip(b.column(0).to_pylist(), b.column(3), strict=True)):
                if r != rep:
                    rep, mine = r, cut([rep_line.as_py()], k)[0]
                near.append(similarity(mine, flat[bounds[i] : bounds[i + 1]]) >= threshold)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(near, pa.bool_())], ["rep", "id", "near"])

    asked = members.withColumn("salt", salt).join(first, ["rep", "salt"]).select("rep", "id", "line", "rep_line")
    told, _ = written(asked.mapInArrow(star, "rep long, id long, near boolean"), "hot-stars")
    far = told.where("not near")
    left = far.groupBy("rep").agg(F.count("*").alias("m"))
    half = max(1, hot // 2)
    chunk = lambda n, seed: F.pmod(F.xxhash64("id", F.lit(seed)), F.ceil(F.col(n) / half)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), (F.ceil(F.col(n) / half) - 1).cast("int")))
    both = members.join(left, "rep")
    rest = both.join(far.select("rep", "id"), ["rep", "id"]).select("rep", chunk("m", 1).alias("u"), every("n").alias("a"), "id", "line")
    all_ = both.select("rep", every("m").alias("u"), chunk("n", 2).alias("a"), "id", "line")
    return plain.unionByName(rest.unionByName(all_).dropDuplicates(["rep", "u", "a", "id"])), told.where("near and rep <> id").select(F.col("rep").alias("a"), F.col("id").alias("b"))


def links(shared: DataFrame, texts: DataFrame, threshold: float, k: int, hot: int = HOT_GROUP, cut: Callable = digests) -> DataFrame:
    """(a, b) edges between ids of lines that are similar enough; ``cut`` gives the sorted hashes of lines' pieces."""
    names = ["rep", "u", "a"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in sorted_runs(batches, names):
            ids = t.column("id").to_numpy()
            a, b = links_in_runs(run_bounds([t.column(c).to_numpy() for c in names]), *cut(t.column("line").to_pylist(), k), threshold)
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(ids[a]), pa.array(ids[b])], ["a", "b"])

    rows, known = groups(shared, texts.dropDuplicates(["id"]), threshold, k, hot, cut)
    met = rows.repartition(*names).sortWithinPartitions(*names, "id").mapInArrow(run, "a long, b long")
    return met if known is None else met.unionByName(known)


def dropped_lines(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, k: int = SHINGLE, hot: int = HOT_GROUP) -> DataFrame:
    """(doc_id, mark, gone array<int>): the numbers of the lines that go, for documents that lose any."""
    spark = docs.sparkSession
    lines, lines_path = written(hashed_lines(docs, bands, rows, k), "lines")
    shared, shared_path = written(packed_keys(lines), "shared-bands")
    texts = candidate_texts(docs, candidate_map(shared))
    comp = connected_components(links(shared, texts, threshold, k, hot))
    # (doc_id, mark, line_no) as one number, so that minima stay in hash aggregates
    inside = F.shiftleft(F.col("mark").cast("long"), 31) + F.col("line_no")
    occ = lines.where("bucket is null").select("h1", "h2", "doc_id", "mark", "line_no", (F.col("doc_id").cast("decimal(19,0)") * F.lit(1 << 62).cast("decimal(19,0)") + inside.cast("decimal(19,0)")).cast("decimal(38,0)").alias("place"))
    # one shuffle by the first half of the hash serves classes and links; classes whose second halves differ are left alone
    classes = occ.groupBy("h1").agg(F.min("place").alias("keep"), F.count("*").alias("n"), F.min("h2").alias("low"), F.max("h2").alias("high")).where("low = high")
    named = classes.join(comp.hint("shuffle_hash"), classes.h1 == comp.node, "left").where("n > 1 or root is not null").select("h1", "keep", "root")
    marked, _ = written(named, "line-classes")
    first = marked.where("root is not null").groupBy("root").agg(F.min("keep").alias("keep"))
    kept = marked.where("root is not null").select("h1", "root").join(first, "root").select("h1", "keep").unionByName(marked.where("root is null").select("h1", "keep"))
    gone = occ.join(kept.hint("shuffle_hash"), "h1").where(F.col("place") != F.col("keep"))
    out, _ = written(gone.groupBy("doc_id", "mark").agg(F.collect_set("line_no").alias("gone")), "dropped-lines")
    drop_path(spark, lines_path)
    drop_path(spark, shared_path)
    return out


def without_lines(docs: DataFrame, gone: DataFrame, counts: bool = False) -> DataFrame:
    """docs with the lines of ``gone`` cut out of text; with ``counts`` also n_lines and n_dropped."""
    doc, mark, drop = (free_name(docs, n) for n in ("_doc", "_mark", "_gone"))
    named = gone.select(F.col("doc_id").alias(doc), F.col("mark").alias(mark), F.col("gone").alias(drop))
    joined = docs.join(named.hint("shuffle_hash"), (docs["doc_id"].cast("long") == F.col(doc)) & (mark_column("text") == F.col(mark)), "left").drop(doc, mark)
    columns = docs.columns
    schema = StructType([*docs.schema, *([StructField("n_lines", LongType()), StructField("n_dropped", LongType())] if counts else [])])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text"):
                at = b.schema.get_field_index("text")
                col, drops = b.column(at), b.column(b.schema.get_field_index(drop)).to_pylist()
                mask = np.array([d is not None for d in drops], bool) & np.asarray(pc.is_valid(col))
                lost = np.zeros(len(drops), np.int64)
                if mask.any():
                    fresh = []
                    for i in np.flatnonzero(mask).tolist():
                        out, parts = set(drops[i]), col[i].as_py().split("\n")
                        kept = [s for j, s in enumerate(parts) if j not in out]
                        lost[i] = len(parts) - len(kept)
                        fresh.append("\n".join(kept))
                    new = pc.replace_with_mask(col, pa.array(mask), pa.array(fresh, col.type))
                else:
                    new = col
                arrays = [new if c == "text" else b.column(b.schema.get_field_index(c)) for c in columns]
                if counts:
                    n = pc.add(pc.count_substring(pc.fill_null(col, ""), "\n"), 1)
                    arrays += [pc.cast(n, pa.int64()), pa.array(lost)]
                yield pa.RecordBatch.from_arrays(arrays, names=[*columns, *["n_lines", "n_dropped"] * counts])

    return joined.mapInArrow(run, schema)


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with the text that is left, its lines and how many of them went."""
    docs = table(spark, sf_dir, "documents")
    return without_lines(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), dropped_lines(docs), counts=True)


def stage_line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without repeated and nearly repeated lines; all columns stay, n_chars follows the text."""
    return with_length(without_lines(docs, dropped_lines(docs)))
