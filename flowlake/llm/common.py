"""Shared pieces of the training-data operators: tables, lineage cuts, hashed words, components."""

from __future__ import annotations

import ctypes
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U = np.uint64
_R = 0x9E3779B97F4A7C15  # odd, so it has an inverse modulo 2**64
_RINV = pow(_R, -1, 1 << 64)
_POWERS: dict[str, np.ndarray] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def session_dir(spark: SparkSession) -> str:
    """The checkpoint folder: the session's spark.checkpoint.dir; only on one machine, where that is unset (tests), a local one."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="flowlake-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage through the shared checkpoint folder, so that a lost executor costs a re-read only."""
    session_dir(df.sparkSession)
    return df.checkpoint()


#: Bytes of an Arrow batch on its way to Python, where the session allows more.
ARROW_BYTES = 16 << 20


def bound_batches(spark: SparkSession) -> None:
    """Bound Arrow batches by bytes too (a setting of the running session): rows of long texts are few to a batch."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(key).lower().rstrip("b")
    if not now.isdigit() or int(now) > ARROW_BYTES:
        spark.conf.set(key, str(ARROW_BYTES))


def pieces(batch: pa.RecordBatch, texts: list[int], most: int, rows: int = 1000) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose texts (columns by place) hold about most bytes, or one row of more."""
    size = np.zeros(batch.num_rows, dtype=np.int64)
    for i in texts:
        size += pc.fill_null(pc.binary_length(batch.column(i)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    total = np.cumsum(size)
    at = 0
    while at < batch.num_rows:
        before = total[at - 1] if at else 0
        to = min(at + rows, max(at + 1, int(np.searchsorted(total, before + most, side="right"))))
        yield batch.slice(at, to - at)
        at = to


def release() -> None:
    """Give freed memory back at a task's end: the next stages reuse the Python worker, and what it holds counts as the executor's."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash, elementwise."""
    h = h ^ (h >> U(30))
    h = h * U(0xBF58476D1CE4E5B9)
    h = h ^ (h >> U(27))
    h = h * U(0x94D049BB133111EB)
    return h ^ (h >> U(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of R and of its inverse; tables longer than a block (of a longer word) aren't kept."""
    if "up" in _POWERS and len(_POWERS["up"]) >= n:
        return _POWERS["up"], _POWERS["down"]
    made = {}
    for key, base in (("up", _R), ("down", _RINV)):
        p = np.full(max(n, 1 << 16), U(base), dtype=U)
        p[0] = U(1)
        made[key] = np.multiply.accumulate(p)
    if n <= HASH_BLOCK + (HASH_BLOCK >> 4):
        _POWERS.update(made)
    return made["up"], made["down"]


def classes(separators: bytes) -> np.ndarray:
    """256 flags: is this byte part of a word."""
    flags = np.ones(256, dtype=bool)
    flags[list(separators)] = False
    return flags


SPACES = bytes([0x20, *range(0x09, 0x0E)])
WHITE = classes(SPACES)
#: Letters and digits of ASCII and every byte of other characters.
WORDS = classes(bytes(b for b in range(128) if not chr(b).isalnum()))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


#: Bytes of a text that are hashed at a time; the tables of powers stay a little longer than that.
HASH_BLOCK = 1 << 20


def hashed_words(raw: bytes, word_bytes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and 64-bit hashes of the words of a UTF-8 text; A-Z count as a-z.

    Long texts go in blocks that end between words.
    """
    whole = np.frombuffer(raw, dtype=np.uint8)
    parts, at = [], 0
    while at < len(whole) or not parts:
        to = min(len(whole), at + HASH_BLOCK)
        while to < len(whole) and word_bytes[whole[to]]:
            gap = np.flatnonzero(~word_bytes[whole[to : to + 4096]])
            to = to + int(gap[0]) if len(gap) else min(len(whole), to + 4096)
        start, end, h = _hashed(whole[at:to], word_bytes)
        parts.append((start + at, end + at, h))
        at = max(to, 1)
    return parts[0] if len(parts) == 1 else tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def _hashed(part: np.ndarray, word_bytes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A prefix sum of byte * R**i modulo 2**64 gives every word's polynomial hash at once."""
    b = LOWER[part]
    flags = np.empty(len(b) + 2, dtype=np.int8)
    flags[0] = flags[-1] = 0
    flags[1:-1] = word_bytes[b]
    edges = np.flatnonzero(np.diff(flags))
    start, end = edges[::2], edges[1::2]
    if not len(start):
        return start, end, np.empty(0, dtype=U)
    up, down = _powers(len(b) + 1)
    total = np.zeros(len(b) + 1, dtype=U)
    np.cumsum((b.astype(U) + U(1)) * up[: len(b)], out=total[1:])
    return start, end, mix((total[end] - total[start]) * down[start] + (end - start).astype(U) * U(0xD6E8FEB86659FD93))


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(id, component) for every vertex of edges (a, b); component is the smallest id reachable.

    Alternating large-star and small-star contraction: each round links every vertex to the smallest
    neighbour it has, so that the number of rounds is logarithmic and no group is ever gathered in one
    task. A round's joins have plain exchanges on both sides, so that hubs can be split at run time.
    """
    now = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    seen = None
    for _ in range(rounds):
        mark = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b") % 1_000_000_007).alias("h")).first()
        if (mark.n, mark.h) == seen or not mark.n:
            break
        seen = (mark.n, mark.h)
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = cut(both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")))
        large = both.join(least.hint("merge"), "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = cut(large.where("a <> b").distinct())
        least = cut(large.groupBy("a").agg(F.min("b").alias("m")))
        small = large.join(least.hint("merge"), "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*")
        now = cut(small.where("a <> b").distinct())
    return now.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct())
