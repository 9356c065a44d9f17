"""Byte-level BPE by overlapping chunks.

A long text is cut into overlapping chunks at fixed places, each pre-tokenised by itself. Matching runs left to right and
keeps no state across a match, so once two neighbouring chunks share a match boundary inside their overlap they agree from
there on; the text is cut at such a boundary and the pieces are encoded one by one. Where an overlap holds no shared
boundary (one very long word), the left chunk is read on until it meets a boundary of a later one. Decoding concatenates
the raw bytes of the ids.

The chunks of texts of over LONG_CHARS characters are rows of their own, which any task may pre-tokenise and encode; only
the boundaries in the overlaps are brought together to find the cuts, and the ids to digest them in order.

Cases: a null text is an empty one and has no ids; repeated rows give repeated results; lone surrogates are replaced as
tiktoken does; extra columns are ignored.
"""

from __future__ import annotations

import base64
import functools
import hashlib
from array import array
from collections.abc import Iterator

from pairloom import _tokenizer_assets
import pyarrow as pa
import regex
import tiktoken
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import slices, table, written

CHUNK_CHARS = 32_768
OVERLAP_CHARS = 1_024
#: Longer texts are dealt over tasks by chunks.
LONG_CHARS = 8 * CHUNK_CHARS


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


@functools.lru_cache(maxsize=4)
def encoding(path: str, pattern: str) -> tiktoken.Encoding:
    """The encoder over a rank file, one per worker process."""
    return tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=load_ranks(path), special_tokens={})


@functools.lru_cache(maxsize=4)
def splitter(pattern: str) -> regex.Pattern:
    return regex.compile(pattern)


def part_ends(part: str, last: bool, split: regex.Pattern) -> list[int]:
    """Ends of the matches in one chunk at which a text can be cut; unless the chunk ends the text, those that its end may have changed are left out."""
    ends = [m.end() for m in split.finditer(part)]
    if not last:
        # the last match may go on behind the chunk, and the one before may look ahead at it
        ends = ends[:-2]
    # behind white space a match may depend on what follows
    return [e for e in ends if not part[e - 1].isspace()]


def chunk_count(n: int, chunk: int, overlap: int) -> int:
    """Chunks of a text, so that the last is longer than an overlap."""
    return max(1, -(-(n - overlap) // chunk))


def cut_points(text: str, pattern: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS) -> list[int]:
    """Positions, 0 and the length included, where the text can be cut so that its pieces encode as in the whole."""
    n = len(text)
    k = chunk_count(n, chunk, overlap)
    if k == 1:
        return [0, n]
    split = splitter(pattern)
    ends = [{i * chunk + e for e in part_ends(text[i * chunk : (i + 1) * chunk + overlap], i == k - 1, split)} for i in range(k)]
    cuts, i = [0], 0
    while i < k - 1:
        shared = [e for e in ends[i] & ends[i + 1] if e > (i + 1) * chunk]
        if shared:
            at, i = min(shared), i + 1
        else:
            later = ((m.end(), min((m.end() - 1) // chunk, k - 1)) for m in split.finditer(text, cuts[-1]))
            at, i = next(((e, j) for e, j in later if j > i and e in ends[j]), (n, k))
        if at < n:
            cuts.append(at)
    cuts.append(n)
    return cuts


def encode(text: str, path: str, pattern: str, chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS) -> list[int]:
    enc = encoding(path, pattern)
    cuts = cut_points(text, pattern, chunk, overlap)
    if len(cuts) == 2:
        return enc.encode_ordinary(text)
    ids: list[int] = []
    for a, b in zip(cuts, cuts[1:], strict=False):
        ids.extend(enc.encode_ordinary(text[a:b]))
    return ids


def decode(ids: list[int], path: str, pattern: str) -> bytes:
    return encoding(path, pattern).decode_bytes(ids)


def digest_row(ids: list[int], path: str, pattern: str) -> tuple[int, str, str]:
    """(number of ids, SHA-256 of the ids, SHA-256 of the decoded bytes)."""
    return len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(decode(ids, path, pattern)).hexdigest()


def encoded(docs: DataFrame, path: str, pattern: str, id_column: str = "doc_id", text_column: str = "text", chunk: int = CHUNK_CHARS, overlap: int = OVERLAP_CHARS, keep_ids: bool = True, long_chars: int = LONG_CHARS) -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256, and ids array<int> unless ``keep_ids`` is off) for every row."""
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * keep_ids

    def table_of(doc: list[int], rows: list[tuple[int, str, str]], kept: list[list[int]]) -> pa.RecordBatch:
        n, ids_sha, raw_sha = zip(*rows, strict=True)
        out = [pa.array(doc, pa.int64()), pa.array(n, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(raw_sha, pa.string())]
        return pa.RecordBatch.from_arrays(out + [pa.array(kept, pa.list_(pa.int32()))] * keep_ids, ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids"] * keep_ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text"):
                rows, kept = [], []
                for t in b.column(1):
                    ids = encode(t.as_py() or "", path, pattern, chunk, overlap)
                    rows.append(digest_row(ids, path, pattern))
                    if keep_ids:
                        kept.append(ids)
                yield table_of(b.column(0).to_pylist(), rows, kept)

    src = docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text"))
    size = F.coalesce(F.length("text"), F.lit(0))
    short = src.where(size <= long_chars).mapInArrow(run, schema)
    parts, _ = written(chunked(src.where(size > long_chars), chunk, overlap), "bpe-chunks")
    if not parts.take(1):
        return short
    pieces = encoded_parts(parts, path, pattern, chunk, overlap)

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows of one text come in order; digests take their ids piece by piece."""
        enc = encoding(path, pattern)
        at = None

        def done() -> pa.RecordBatch:
            return table_of([doc], [(n, sha_ids.hexdigest(), sha_raw.hexdigest())], [kept])

        for b in batches:
            for row, d, raw in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(3), strict=True):
                if row != at:
                    if at is not None:
                        yield done()
                    at, doc, n, kept, sha_ids, sha_raw = row, d, 0, [], hashlib.sha256(), hashlib.sha256()
                ids = array("i", raw.as_py()).tolist()
                sha_ids.update((" " * (n > 0) + " ".join(map(str, ids))).encode())
                sha_raw.update(enc.decode_bytes(ids))
                n += len(ids)
                if keep_ids:
                    kept += ids
        if at is not None:
            yield done()

    return short.unionByName(pieces.repartition("row").sortWithinPartitions("row", "no").mapInArrow(fold, schema))


def chunked(docs: DataFrame, chunk: int, overlap: int) -> DataFrame:
    """(row, doc_id, no, last, part): the overlapping chunks of each text; row tells repeated rows apart."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ctx = TaskContext.get()
        row = (ctx.partitionId() if ctx else 0) << 40
        for b in batches:
            for d, t in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                text = t.as_py()
                k = chunk_count(len(text), chunk, overlap)
                for i in range(0, k, 64):
                    no = range(i, min(k, i + 64))
                    yield pa.RecordBatch.from_pydict({"row": [row] * len(no), "doc_id": pa.array([d] * len(no), pa.int64()), "no": pa.array(no, pa.int32()), "last": [j == k - 1 for j in no], "part": [text[j * chunk : (j + 1) * chunk + overlap] for j in no]})
                row += 1

    return docs.mapInArrow(run, "row long, doc_id long, no int, last boolean, part string")


def encoded_parts(parts: DataFrame, path: str, pattern: str, chunk: int, overlap: int) -> DataFrame:
    """(row, doc_id, no, ids binary): the ids of each piece of each chunked text."""

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        split = splitter(pattern)
        for b in batches:
            head, tail = [], []
            for part, last in zip(b.column(4).to_pylist(), b.column(3).to_pylist(), strict=True):
                ends = part_ends(part, last, split)
                head.append([e for e in ends if e <= overlap])
                tail.append([] if last else [e - chunk for e in ends if e > chunk])
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(head, pa.list_(pa.int32())), pa.array(tail, pa.list_(pa.int32()))], ["row", "no", "head", "tail"])

    ends = parts.repartition("row", "no").mapInArrow(windows, "row long, no int, head array<int>, tail array<int>")
    w = W.partitionBy("row").orderBy("no")  # the boundaries in the overlaps of one text
    start = F.when(F.col("no") == 0, 0).otherwise(F.array_min(F.array_intersect(F.lag("tail").over(w), "head")))
    cuts = ends.select("row", "no", start.alias("start")).withColumn("stop", F.lead("start").over(w) + chunk)
    cuts, _ = written(cuts, "bpe-cuts")
    open_ = cuts.where("start is null").select("row").distinct()

    def encode_part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(path, pattern)
        for b in batches:
            ids = [array("i", enc.encode_ordinary(part[start:stop])).tobytes() for part, start, stop in zip(*(b.column(c).to_pylist() for c in (3, 4, 5)), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(ids, pa.binary())], ["row", "doc_id", "no", "ids"])

    def encode_whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Texts whose chunks do not all meet in their overlaps are read on where they do not."""
        held: list[str] = []
        for b in batches:
            for row, doc, last, part in zip(*(b.column(c).to_pylist() for c in (0, 1, 3, 4)), strict=True):
                held.append(part if last else part[:chunk])
                if last:
                    ids = encode("".join(held), path, pattern, chunk, overlap)
                    held = []
                    yield pa.RecordBatch.from_pydict({"row": [row], "doc_id": pa.array([doc], pa.int64()), "no": pa.array([0], pa.int32()), "ids": pa.array([array("i", ids).tobytes()], pa.binary())})

    out = "row long, doc_id long, no int, ids binary"
    met = parts.join(cuts.join(open_, "row", "left_anti"), ["row", "no"]).select("row", "doc_id", "no", "part", "start", "stop").mapInArrow(encode_part, out)
    rest = parts.join(open_, "row", "left_semi").select(*parts.columns).repartition("row").sortWithinPartitions("row", "no").mapInArrow(encode_whole, out)
    return met.unionByName(rest)


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the decoded bytes for every document."""
    return encoded(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, keep_ids=False)
