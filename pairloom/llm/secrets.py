"""Secret scans with corpus-wide ownership frequency.

Fixed patterns find candidates in each text; the hash of each candidate's value is counted over distinct repositories
and owners. A value that several owners hold is a widely copied example; one that a single owner holds and that looks
random is live-looking. The base kinds always keep their spans; candidates of the further kinds become spans only where
the ownership says live.

Cases: null and empty texts have no spans; null repositories or owners count as one unnamed value each; repeated rows
give repeated results; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, slices, table, with_length, written

# The base kinds of the contract, in their order.
BASE_KINDS = ("assign", "access", "hex")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]{12,}")
HEX = re.compile(r"[0-9a-f]{32,}")
# Public prefixes of well-known credential formats.
FURTHER = {
    "github": re.compile(r"gh[pousr]_[A-Za-z0-9]{36,}"),
    "slack": re.compile(r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    "google": re.compile(r"AIza[0-9A-Za-z_-]{35}"),
    "stripe": re.compile(r"[rs]k_live_[0-9A-Za-z]{16,}"),
    "jwt": re.compile(r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    "bearer": re.compile(r"Bearer\x20+([A-Za-z0-9+/_.=-]{20,})"),
}
NEEDLES = {"github": "gh", "slack": "xox", "google": "AIza", "stripe": "k_live_", "jwt": "eyJ", "bearer": "Bearer"}
# How any candidate of a further kind begins, read alike by Java and Python.
BEGINS = {
    "github": r"gh[pousr]_[A-Za-z0-9]{36}",
    "slack": r"xox[abprs]-[A-Za-z0-9-]{10}",
    "google": r"AIza[0-9A-Za-z_-]{35}",
    "stripe": r"[rs]k_live_[0-9A-Za-z]{16}",
    "jwt": r"eyJ[A-Za-z0-9_-]{8}",
    "bearer": r"Bearer\x20+[A-Za-z0-9+/_.=-]{20}",
}
KINDS = (*BASE_KINDS, *FURTHER)
#: A value that this many owners hold is a copied example.
COPIED_OWNERS = 3
#: Bits of entropy a character that a live-looking value has at least.
LIVE_ENTROPY = 2.5


def candidates(text: str) -> list[tuple[str, int, int, str]]:
    """(kind, start, end, value) of every candidate, by start and then kind; positions in code points."""
    found: list[tuple[str, int, int, str]] = []
    if ":" in text or "=" in text:
        found += [("assign", m.start(), m.end(), m[2]) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    if "AKIA" in text:
        found += [("access", m.start(), m.end(), m[0]) for m in ACCESS.finditer(text)]
    found += [("hex", m.start(), m.end(), m[0]) for m in HEX.finditer(text)]
    for kind, pattern in FURTHER.items():
        if NEEDLES[kind] in text:
            found += [(kind, m.start(), m.end(), m[m.lastindex or 0]) for m in pattern.finditer(text)]
    return sorted(found, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


def entropy(value: str) -> float:
    n = len(value)
    return -sum(c / n * math.log2(c / n) for c in Counter(value).values()) if n else 0.0


def value_hash(value: str) -> bytes:
    return xxhash.xxh3_128_digest(value.encode("utf-8", "surrogatepass"))


SCAN = "row_id long, doc_id long, repo string, owner string, text_key long, n_assign long, n_access long, n_hex long, base_sha256 string, found array<struct<kind:string,rank:int,start:int,stop:int,hash:binary,random:boolean>>"


def scan(docs: DataFrame, repo_column: str, owner_column: str) -> DataFrame:
    """One row a document: base counts and digest, and every candidate with its value's hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ctx = TaskContext.get()
        row = (ctx.partitionId() if ctx else 0) << 40
        for whole in batches:
            for b in slices(whole, "text"):
                rows = []
                for t in b.column(3):
                    found = candidates(t.as_py() or "")
                    base = [x for x in found if x[0] in BASE_KINDS]
                    count = Counter(x[0] for x in base)
                    digest = hashlib.sha256(",".join(f"{k}:{s}:{e}" for k, s, e, _ in base).encode()).hexdigest()
                    rows.append((row, *(count[k] for k in BASE_KINDS), digest, [{"kind": k, "rank": KINDS.index(k), "start": s, "stop": e, "hash": value_hash(v), "random": entropy(v) >= LIVE_ENTROPY} for k, s, e, v in found]))
                    row += 1
                cols = list(zip(*rows, strict=True))
                kind = pa.list_(pa.struct([("kind", pa.string()), ("rank", pa.int32()), ("start", pa.int32()), ("stop", pa.int32()), ("hash", pa.binary()), ("random", pa.bool_())]))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(cols[0], pa.int64()), b.column(0), b.column(1), b.column(2), b.column(4), *(pa.array(c, pa.int64()) for c in cols[1:4]), pa.array(cols[4], pa.string()), pa.array(cols[5], kind)],
                    ["row_id", "doc_id", "repo", "owner", "text_key", "n_assign", "n_access", "n_hex", "base_sha256", "found"],
                )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(repo_column).cast("string").alias("repo"), F.col(owner_column).cast("string").alias("owner"), F.col("text").cast("string").alias("text"), F.xxhash64(F.col("text").cast("string")).alias("text_key")).mapInArrow(run, SCAN)


def ownership(scanned: DataFrame, copied_owners: int = COPIED_OWNERS) -> DataFrame:
    """(hash, repos, owners, copied) of each candidate value over the whole corpus; each step is combined before its shuffle."""
    each = scanned.select("repo", "owner", F.explode("found").alias("f")).select("repo", "owner", F.col("f.hash").alias("hash"))
    by_repo = each.groupBy("hash", "owner", "repo").agg(F.lit(1).alias("one"))
    by_owner = by_repo.groupBy("hash", "owner").agg(F.count("*").alias("repos"))
    return by_owner.groupBy("hash").agg(F.sum("repos").alias("repos"), F.count("*").alias("owners")).withColumn("copied", F.col("owners") >= copied_owners)


def judged(scanned: DataFrame, copied_owners: int = COPIED_OWNERS) -> DataFrame:
    """(row_id, spans string, n_live, n_copied) for rows with candidates."""
    flat = scanned.where(F.size("found") > 0).select("row_id", F.explode("found").alias("f")).select("row_id", "f.*")
    with_owner = flat.join(ownership(scanned, copied_owners), "hash")
    live = ~F.col("copied") & F.col("random")
    marked = with_owner.withColumn("live", live).withColumn("kept", (F.col("rank") < len(BASE_KINDS)) | live)
    span = F.struct("start", "rank", "stop", F.concat_ws(":", "kind", F.col("start").cast("string"), F.col("stop").cast("string")).alias("s"))
    return marked.groupBy("row_id").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list(F.when(F.col("kept"), span))), lambda x: x.s), ",").alias("spans"),
        F.count_if("live").alias("n_live"),
        F.count_if("copied").alias("n_copied"),
    )


def scanned_secrets(docs: DataFrame, repo_column: str = "doc_id", owner_column: str = "source", copied_owners: int = COPIED_OWNERS) -> DataFrame:
    """Every row's base counts and digest, all spans, and how many candidates are live-looking or widely copied."""
    rows, _ = written(scan(docs, repo_column, owner_column), "secret-candidates")
    verdict = judged(rows, copied_owners)
    none = rows.where(F.size("found") == 0).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", F.lit("").alias("spans"), F.lit(0).cast("long").alias("n_live"), F.lit(0).cast("long").alias("n_copied"))
    some = rows.where(F.size("found") > 0).join(verdict, "row_id").select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_live", "n_copied")
    return none.unionByName(some)


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets in every document: a document is a repository, its source the owner."""
    return scanned_secrets(table(spark, sf_dir, "documents"))


def redact(text: str, live: set[bytes]) -> str:
    """The text with base spans and live further spans replaced; overlapping spans are replaced as one."""
    spans = [(s, e, k) for k, s, e, v in candidates(text) if k in BASE_KINDS or value_hash(v) in live]
    out, at = [], 0
    for i, (s, e, k) in enumerate(spans):
        if e <= at and i:
            continue
        if s >= at:
            out += [text[at:s], f"[removed {k}]"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def asks_owners(text: F.Column) -> F.Column:
    """Whether a text may hold a candidate that only the ownership of its value can judge; never null."""
    any_kind = F.lit(False)
    for kind, begin in BEGINS.items():
        any_kind = any_kind | (text.contains(NEEDLES[kind]) & text.rlike(begin))
    return F.coalesce(any_kind, F.lit(False))


def redacted(docs: DataFrame, repo_column: str = "doc_id", owner_column: str = "source", copied_owners: int = COPIED_OWNERS) -> DataFrame:
    """docs with the secrets in text replaced; every row and column stays. A null text stays null.

    Base spans go whoever owns them, so only texts with candidates of further kinds are shuffled, to meet the live
    values among theirs by the hash of the text. Whether a value is live holds for the whole corpus; texts whose hashes
    clash get each other's values beside their own, which changes neither.
    """
    key, mark = free_name(docs, "_text_key"), free_name(docs, "_live")
    rows, _ = written(scan(docs, repo_column, owner_column).where(F.size("found") > 0), "secret-candidates")
    asked = rows.select("text_key", F.explode(F.filter("found", lambda f: (f["rank"] >= len(BASE_KINDS)) & f["random"])).alias("f")).select("text_key", F.col("f.hash").alias("hash")).distinct()
    live = asked.join(ownership(rows, copied_owners).where(~F.col("copied")).select("hash"), "hash").groupBy(F.col("text_key").alias(key)).agg(F.collect_set("hash").alias(mark))
    columns = docs.columns

    def replaced(df: DataFrame) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for whole in batches:
                for b in slices(whole, "text"):
                    i, j = b.schema.get_field_index("text"), b.schema.get_field_index(mark)
                    marks = b.column(j).to_pylist() if j >= 0 else [None] * b.num_rows
                    texts = [t and redact(t, set(m or ())) for t, m in zip(b.column(i).to_pylist(), marks, strict=True)]
                    arrays = [pa.array(texts, b.column(i).type) if c == "text" else b.column(b.schema.get_field_index(c)) for c in columns]
                    yield pa.RecordBatch.from_arrays(arrays, names=columns)

        return df.mapInArrow(run, docs.schema)

    text = F.col("text").cast("string")
    asking = docs.where(asks_owners(text)).withColumn(key, F.xxhash64(text)).join(live, key, "left").drop(key)
    return replaced(docs.where(~asks_owners(text))).unionByName(replaced(asking))


def stage_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with their secrets replaced; n_chars follows the text."""
    return with_length(redacted(docs))
