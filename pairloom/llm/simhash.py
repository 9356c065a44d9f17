"""SimHash near-duplicates: 64-bit fingerprints linked within a Hamming radius by the generalised pigeonhole principle.

Bits that agree often are put in one partition. For m partitions and radius r, thresholds T with sum(T) = r - m + 1
(T = -1: the partition is not probed) lose no pair. A dynamic programme picks the thresholds, and the number of
partitions is the cheapest by estimated probe rows and candidate pairs. A bounded sample serves the estimate only: any
plan gives the same links, only at another cost.

Cases: a null or blank text has no words and fingerprint zero, linked like any other; one or two words are one shingle;
exact copies share one fingerprint and are linked once; rows with a null doc_id get a fingerprint but link nothing
(component_id null); an empty table gives an empty result; extra columns are ignored.

The pipeline's stage links texts whose five-word shingles have a Jaccard similarity of 0.8 or more, checked exactly. Its
candidates are the texts whose fingerprints of five-word shingles are equal or linked as above; as a similarity of 0.8
often leaves more than 3 differing bits, texts that share a band of MinHash minima are candidates as well.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StructField, StructType

from .common import free_name, quoted, run_bounds, slices, sorted_runs, table, written
from .components import connected_components
from .lines import band_keys, links, shared_keys

BITS = 64
SEED = 42
#: Differing bits of fingerprints that are linked.
RADIUS = 3
#: Fingerprints read to plan the probing; it bears on cost only.
PLAN_SAMPLE = 2048
#: Distinct fingerprints under one key beyond which the key is split by the bits that it leaves open.
HOT_KEY = 50_000
#: The near-duplicate stage: words of a shingle, least similarity, bands and rows of its signature (0.9999994 of the pairs
#: at exactly 0.8 share a band), and texts of a group beyond which it is split.
WORDS = 5
SIMILARITY = 0.8
BANDS = 20
ROWS = 3
HOT_TEXTS = 1_000


def fingerprint(text: str | None, words: int = 3) -> int:
    """The fingerprint as an unsigned integer."""
    if not text:
        return 0
    ws = text.encode("utf-8", "surrogatepass").lower().split()
    if not ws:
        return 0
    digest, join = xxhash.xxh64_digest, b" ".join
    if len(ws) < words:
        shingles = [join(ws)]
    else:
        shingles = map(join, zip(*(ws[i:] for i in range(words)), strict=False))
    raw = np.frombuffer(b"".join([digest(s, SEED) for s in shingles]), np.uint8).reshape(-1, 8)
    n = len(raw)
    counts = np.zeros(BITS, np.int64)
    for i in range(0, n, 1 << 16):
        counts += np.unpackbits(raw[i : i + (1 << 16)], axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > n).tobytes(), "big")


def fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    """(doc_id, fp long): fp holds the 64 bits of the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.array([fingerprint(t.as_py(), words) for t in b.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps)], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, fp long")


@dataclass(frozen=True)
class Plan:
    """Bit positions of each probed partition and its threshold."""

    groups: tuple[tuple[int, ...], ...]
    thresholds: tuple[int, ...]
    cost: float


def group_bits(fps: np.ndarray, m: int) -> list[tuple[int, ...]]:
    """Cuts the bits into m partitions of near equal width, the most correlated bits together."""
    width = [BITS // m + (i < BITS % m) for i in range(m)]
    if len(fps) < 3:
        bits = list(range(BITS))
        return [tuple(bits[sum(width[:i]) : sum(width[: i + 1])]) for i in range(m)]
    x = ((fps[:, None] >> np.arange(BITS, dtype=np.uint64)) & np.uint64(1)).astype(np.float64)
    x -= x.mean(axis=0)
    sd = x.std(axis=0)
    corr = np.abs(x.T @ x / len(x)) / np.maximum(np.outer(sd, sd), 1e-9)
    free, out = set(range(BITS)), []
    for w in width:
        part = [max(free, key=lambda j: (corr[j, sorted(free)].sum(), -j))]
        free.remove(part[0])
        while len(part) < w:
            j = max(free, key=lambda j: (corr[j, part].sum(), -j))
            part.append(j)
            free.remove(j)
        out.append(tuple(sorted(part)))
    return out


def mask_of(group: tuple[int, ...]) -> np.uint64:
    return np.uint64(sum(1 << j for j in group))


def allocate(fps: np.ndarray, n: int, radius: int, parts: tuple[int, ...] = (2, 3, 4), pair_cost: float = 0.01) -> Plan:
    """The cheapest plan for n fingerprints like the sampled ``fps``: probe rows plus ``pair_cost`` a candidate pair."""
    best: Plan | None = None
    for m in parts:
        if m > radius + 1:
            continue
        groups = group_bits(fps, m)
        cost = []
        for g in groups:
            x = fps & mask_of(g)
            hist = np.zeros(BITS + 1)
            for i in range(0, len(x), 256):
                hist += np.bincount(np.bitwise_count(x[i : i + 256, None] ^ x[None, :]).ravel(), minlength=BITS + 1)
            hist[0] -= len(x)  # a fingerprint with itself
            near = np.cumsum(hist) / max(1, len(x) * (len(x) - 1))
            near = np.maximum(near, 2.0 ** -len(g))
            ones = np.bitwise_count(x).astype(np.float64)
            rows, row = np.zeros(len(x)), [0.0]
            choose = np.ones(len(x))
            for t in range(radius + 1):
                rows = rows + choose
                choose = choose * np.maximum(ones - t, 0) / (t + 1)
                row.append(n * float(rows.mean()) if len(x) else float(n))
            cost.append([0.0] + [row[t + 1] + pair_cost * near[t] * n * n / 2 for t in range(radius + 1)])
        # dynamic programme over partitions; spent counts T + 1 each, in all radius - m + 1 + m = radius + 1
        table_ = {0: (0.0, ())}
        for c in cost:
            after: dict[int, tuple[float, tuple[int, ...]]] = {}
            for spent, (total, ts) in table_.items():
                for t in range(-1, radius - spent + 1):
                    key, val = spent + t + 1, (total + c[t + 1], (*ts, t))
                    if key <= radius + 1 and (key not in after or val < after[key]):
                        after[key] = val
            table_ = after
        total, ts = table_[radius + 1]
        kept = [(g, t) for g, t in zip(groups, ts, strict=True) if t >= 0]
        plan = Plan(tuple(g for g, _ in kept), tuple(t for _, t in kept), total)
        if best is None or plan.cost < best.cost:
            best = plan
    assert best is not None
    return best


def lowered(x: np.ndarray, group: tuple[int, ...], threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """(row index, key) of every value that arises when up to ``threshold`` set bits of the partition are cleared.

    Two values at most ``threshold`` apart in the partition share their common lower bound as a key.
    """
    base = x & mask_of(group)
    rows, keys = [np.arange(len(x))], [base]
    for t in range(1, threshold + 1):
        for bits in combinations(group, t):
            b = mask_of(bits)
            hit = np.flatnonzero((base & b) == b)
            rows.append(hit)
            keys.append(base[hit] ^ b)
    return np.concatenate(rows), np.concatenate(keys)


def probe_keys(uniq: DataFrame, plan: Plan) -> DataFrame:
    """(part int, key long, fp, rep) rows: the keys under which each distinct fingerprint is compared."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 4096):
                s = b.slice(i, 4096)
                fp, rep = s.column(0).to_numpy(), s.column(1).to_numpy()
                for p, (g, t) in enumerate(zip(plan.groups, plan.thresholds, strict=True)):
                    at, key = lowered(fp.view(np.uint64), g, t)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), p, np.int32)), pa.array(key.view(np.int64)), pa.array(fp[at]), pa.array(rep[at])], ["part", "key", "fp", "rep"])

    return uniq.select("fp", "rep").mapInArrow(run, "part int, key long, fp long, rep long")


def split_hot(keys: DataFrame, plan: Plan, radius: int, hot: int) -> DataFrame:
    """Gives members of keys with over ``hot`` rows finer keys: exact values of radius + 1 cuts of the bits outside the partition.

    Of two fingerprints within the radius, one cut of the other bits agrees, so no pair is lost.
    """
    counts = keys.groupBy("part", "key").agg(F.count("*").alias("n")).where(F.col("n") > hot).select("part", "key")
    if not counts.take(1):
        return keys.withColumn("sub", F.lit(-1)).withColumn("subkey", F.lit(0).cast("long"))
    cuts = []
    for g in plan.groups:
        other = [j for j in range(BITS) if j not in g]
        cuts.append([int(mask_of(tuple(other[i :: radius + 1])).view(np.int64)) for i in range(radius + 1)])
    cut = F.array(*[F.array(*[F.lit(m) for m in row]) for row in cuts])
    tagged = keys.join(counts.withColumn("is_hot", F.lit(True)), ["part", "key"], "left")
    plain = tagged.where("is_hot is null").drop("is_hot").withColumn("sub", F.lit(-1)).withColumn("subkey", F.lit(0).cast("long"))
    finer = tagged.where("is_hot").drop("is_hot").withColumn("cut", cut[F.col("part")]).select("part", "key", "fp", "rep", F.posexplode("cut").alias("sub", "bits"))
    return plain.unionByName(finer.select("part", "key", "fp", "rep", "sub", F.col("fp").bitwiseAND(F.col("bits")).alias("subkey")))


def link_run(fp: np.ndarray, rep: np.ndarray, radius: int) -> tuple[list[int], list[int]]:
    """Edges of a spanning forest over the links inside one run, by breadth-first search: each row is reached once."""
    left = np.arange(len(fp))
    a: list[int] = []
    b: list[int] = []
    while len(left) > 1:
        start, left = left[0], left[1:]
        front = np.array([start])
        while len(front) and len(left):
            hit = np.zeros(len(left), bool)
            for i in range(0, len(front), 64):
                hit |= (np.bitwise_count(fp[front[i : i + 64], None] ^ fp[None, left]) <= radius).any(axis=0)
            front = left[hit]
            left = left[~hit]
            a.extend([int(rep[start])] * len(front))
            b.extend(rep[front].tolist())
    return a, b


def linked(keys: DataFrame, radius: int) -> DataFrame:
    """(a, b) edges between representatives of fingerprints under a common key and within the radius."""
    names = ["part", "key", "sub", "subkey"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in sorted_runs(batches, names):
            cols = [t.column(k).to_numpy() for k in names]
            fp, rep = t.column("fp").to_numpy().view(np.uint64), t.column("rep").to_numpy()
            at = run_bounds(cols)
            size = np.diff(at)
            a: list[int] = []
            b: list[int] = []
            row_size = np.repeat(size, size)
            end = np.repeat(at[1:], size)
            for lag in range(1, 17):  # short runs: all pairs at once, by distance in the run
                i = np.flatnonzero((row_size <= 16) & (np.arange(len(fp)) + lag < end))
                if not len(i):
                    break
                ok = i[np.bitwise_count(fp[i] ^ fp[i + lag]) <= radius]
                a.extend(rep[ok].tolist())
                b.extend(rep[ok + lag].tolist())
            for r in np.flatnonzero(size > 16):
                x, y = link_run(fp[at[r] : at[r + 1]], rep[at[r] : at[r + 1]], radius)
                a.extend(x)
                b.extend(y)
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    spread = keys.select(*names, "fp", "rep").repartition(*names).sortWithinPartitions(*names, "fp")
    return spread.mapInArrow(run, "a long, b long")


def fingerprint_links(uniq: DataFrame, radius: int = RADIUS, hot: int = HOT_KEY) -> DataFrame:
    """(a, b) edges between the representatives of distinct fingerprints (fp, rep) within the radius."""
    n = uniq.count()
    sample = np.array([r[0] for r in uniq.select("fp").orderBy(F.xxhash64("fp"), "fp").limit(PLAN_SAMPLE).collect()], np.int64).view(np.uint64)
    plan = allocate(sample, n, radius)
    return linked(split_hot(probe_keys(uniq, plan), plan, radius, hot), radius)


def near_duplicates(docs: DataFrame, radius: int = RADIUS, words: int = 3, hot: int = HOT_KEY) -> DataFrame:
    """(doc_id, fp, component_id) for every row of docs."""
    fps, _ = written(fingerprints(docs, words), "fingerprints")
    uniq, _ = written(fps.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("rep")), "distinct-fingerprints")
    comp = connected_components(fingerprint_links(uniq, radius, hot))
    roots = uniq.join(comp, uniq.rep == comp.node, "left").select("fp", F.coalesce("root", "rep").alias("component_id"))
    roots, _ = written(roots, "fingerprint-components")
    return fps.join(roots, "fp", "left").select("doc_id", "fp", "component_id")


def op1_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its fingerprint in hexadecimal and the smallest doc_id of its component."""
    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))


def word_shingles(text: str | None, words: int) -> frozenset[bytes]:
    """The set of pieces of ``words`` words; a shorter text is one piece."""
    ws = (text or "").encode("utf-8", "surrogatepass").lower().split()
    return frozenset(map(b" ".join, zip(*(ws[i:] for i in range(words)), strict=False))) or frozenset([b" ".join(ws)])


def shingle_digests(text: str | None, words: int) -> np.ndarray:
    """Distinct 64-bit digests of a text's word shingles, in order."""
    digest = xxhash.xxh64_intdigest
    return np.unique(np.array([digest(s, SEED) for s in word_shingles(text, words)], np.uint64))


def word_digests(texts: list[str], words: int) -> tuple[np.ndarray, np.ndarray]:
    """(flat, bounds): the distinct word shingles of each text as sorted hashes."""
    each = [shingle_digests(t, words) for t in texts]
    return np.concatenate(each) if each else np.zeros(0, np.uint64), np.cumsum([0, *map(len, each)])


def minima(digests: np.ndarray, width: int = BANDS * ROWS) -> np.ndarray:
    """One minimum a permutation, each over all shingles, so that short texts do not share bins."""
    out, keys = np.zeros(width, np.uint64), np.random.default_rng(SEED).integers(0, 1 << 64, (2, width), np.uint64)
    for i in range(0, len(digests), 4096):
        h = digests[i : i + 4096, None] * (keys[0] | np.uint64(1)) ^ keys[1]
        h = (h ^ (h >> np.uint64(32))) * np.uint64(0x9E3779B97F4A7C15)
        low = h.min(axis=0)
        out = np.minimum(out, low) if i else low
    return out


def tagged(docs: DataFrame, words: int, names: tuple[str, str, str, str]) -> DataFrame:
    """docs with a long doc_id, the class of its shingle set (texts of equal sets share it), its band keys and its fingerprint."""

    own = zip(names, (LongType(), LongType(), ArrayType(LongType()), LongType()), strict=True)
    schema = StructType([*docs.schema, *(StructField(n, kind) for n, kind in own)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "text"):
                classes, sigs, fps = [], [], []
                for t in b.column(b.schema.get_field_index("text")).to_pylist():
                    d = shingle_digests(t, words)
                    classes.append(xxhash.xxh3_64_intdigest(d.tobytes(), SEED))
                    sigs.append(minima(d))
                    fps.append(fingerprint(t, words))
                keys = band_keys(np.array(sigs), BANDS)
                at = pa.array(np.arange(0, keys.size + 1, BANDS, dtype=np.int32))
                # the long doc_id comes in as the last column
                own = [pa.array(np.array(classes, np.uint64).view(np.int64)), pa.ListArray.from_arrays(at, pa.array(keys.ravel())), pa.array(np.array(fps, np.uint64).view(np.int64))]
                yield pa.RecordBatch.from_arrays([*b.columns, *own], names=schema.names)

    return docs.withColumn(names[0], F.col("doc_id").cast("long")).mapInArrow(run, schema)


def fingerprint_candidates(classes: DataFrame) -> DataFrame:
    """(rep, id): the classes (h1, fp) of one fingerprint under their smallest, and the smallest of linked fingerprints in pairs."""
    uniq, _ = written(classes.groupBy("fp").agg(F.min("h1").alias("rep"), F.count("*").alias("n")), "class-fingerprints")
    same = classes.join(uniq.where("n > 1"), "fp").select("rep", F.col("h1").alias("id"))
    pairs = fingerprint_links(uniq.select("fp", "rep")).select(F.least("a", "b").alias("rep"), F.greatest("a", "b").alias("id"))
    pairs, _ = written(pairs, "fingerprint-pairs")
    return same.unionByName(pairs).unionByName(pairs.select("rep", F.col("rep").alias("id")))


def stage_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps, of texts joined by steps of similarity 0.8 or more in five-word shingles, the one of smallest doc_id; rows without doc_id stay."""
    return keep_one(docs)


def keep_one(docs: DataFrame, words: int = WORDS, similarity: float = SIMILARITY, hot: int = HOT_TEXTS) -> DataFrame:
    """Docs with one row of each component of near-equal texts; repeated rows of one doc_id are cut to one.

    Candidates have fingerprints within the radius or share a band of MinHash minima, and are linked where the exact Jaccard
    similarity of their shingles is at least ``similarity``. Texts are told apart by doc_id and shingle set, so rows that clash in doc_id lose only their own.
    """
    doc, cls, keys, fp = names = tuple(free_name(docs, n) for n in ("_doc", "_class", "_keys", "_fp"))
    rows, _ = written(tagged(docs, words, names), "tagged-documents")
    named = rows.where(F.col(doc).isNotNull())
    classes, _ = written(named.groupBy(F.col(cls).alias("h1")).agg(F.min(doc).alias("doc"), F.first(keys).alias("keys"), F.min(fp).alias("fp")), "text-classes")
    shared, _ = written(shared_keys(classes).unionByName(fingerprint_candidates(classes)).distinct(), "shared-texts")
    asked = shared.select("id").distinct().join(classes.select(F.col("h1").alias("id"), "doc"), "id")
    texts = named.select(F.col(doc).alias("doc"), F.col(cls).alias("id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("line")).join(asked, ["doc", "id"])
    comp = connected_components(links(shared, texts, similarity, words, hot, word_digests))
    roots = classes.join(comp, classes.h1 == comp.node, "left").select("doc", "h1", F.coalesce("root", "h1").alias("root"))
    first = roots.groupBy("root").agg(F.min(F.struct("doc", "h1")).alias("keep")).select(F.col("keep.doc").alias(doc), F.col("keep.h1").alias(cls))
    kept = named.join(first, [doc, cls], "left_semi").dropDuplicates([doc, cls])
    return kept.select(*map(quoted, docs.columns)).unionByName(rows.where(F.col(doc).isNull()).select(*map(quoted, docs.columns)))
