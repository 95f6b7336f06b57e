"""URL rules by a sorted digest array (operator 4).

Rules (host, path, verdict) are kept as one sorted array of 64-bit xxhash keys beside their full strings, in a file
that Spark ships to every executor. A worker memory-maps it, builds for each URL the candidate keys (every suffix of
whole host labels with every path prefix of a length that some rule has), probes them all by one vectorised binary
search, and confirms hits against the stored strings, so a collision of digests can't give a verdict.

Null URLs and those without `://` have an empty host and path, fit no rule, and get the default verdict. Of several
rules that fit the longest (host and path together) wins; of repeated rules the first. An empty rule list is allowed.
"""

from __future__ import annotations

import atexit
import os
import re
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: The contract's rules: verdict, rule.
RULES = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]
#: Verdict of an URL that no rule fits: a list of exceptions leaves what it doesn't name.
DEFAULT = "allow"
_URL = re.compile(r"(?s).*?://([^/?#]*)([^?#]*)")
_LOWER = {c: c + 32 for c in range(65, 91)}


def split_url(url: str | None) -> tuple[str, str]:
    m = _URL.match(url or "")
    return (m[1].translate(_LOWER), m[2]) if m else ("", "")


def build(rules: list[tuple[str, str]], folder: str) -> str:
    """Write the digest array of rules ('host/path') and return its file: keys, offsets and strings, verdicts."""
    first = {}
    for verdict, rule in rules:
        host, slash, path = rule.partition("/")
        first.setdefault(f"{host.translate(_LOWER)}{slash}{path}", verdict)
    by_key = sorted((xxhash.xxh64_intdigest(r), r, v) for r, v in first.items())
    raw = [r.encode() for _, r, _ in by_key]
    name = os.path.join(folder, f"rules-{uuid.uuid4().hex}.npy")
    keys = np.array([k for k, _, _ in by_key], dtype=np.uint64)
    ends = np.cumsum([0, *map(len, raw)]).astype(np.int64)
    block = np.array([v == "block" for _, _, v in by_key], dtype=np.uint8)
    lengths = np.array(sorted({len(r.partition("/")[2]) for _, r, _ in by_key}), dtype=np.int64)
    labels = max((r.partition("/")[0].count(".") + 1 for _, r, _ in by_key), default=1)
    head = np.array([len(keys), len(lengths), labels], dtype=np.int64)
    body = b"".join([head.tobytes(), keys.tobytes(), ends.tobytes(), lengths.tobytes(), block.tobytes(), *raw])
    np.save(name, np.frombuffer(body, dtype=np.uint8))
    return name


class Digests:
    """The memory-mapped array."""

    def __init__(self, path: str):
        m = np.load(path, mmap_mode="r")
        n, n_len, self.labels = m[:24].view(np.int64).tolist()
        at = 24
        self.keys = m[at : at + 8 * n].view(np.uint64)
        at += 8 * n
        self.ends = m[at : at + 8 * (n + 1)].view(np.int64)
        at += 8 * (n + 1)
        self.lengths = m[at : at + 8 * n_len].view(np.int64).tolist()
        at += 8 * n_len
        self.block = m[at : at + n]
        self.strings = m[at + n :]

    def candidates(self, host: str, path: str) -> list[str]:
        """Longest first."""
        if not host or not path.startswith("/"):
            return []
        # No more of a long host than the rule of most labels has.
        labels = host.rsplit(".", self.labels)
        tails = [".".join(labels[k:]) for k in range(len(labels) > self.labels, len(labels))]
        out = {f"{t}{path[: n + 1]}" for t in tails for n in self.lengths if n < len(path)}
        return sorted(out, key=lambda r: (-len(r), r))

    def probe(self, asked: list[list[str]]) -> list[tuple[str | None, bool]]:
        """For each list of candidates the first that is a stored rule, and whether it blocks."""
        flat = [c for x in asked for c in x]
        owner = np.repeat(np.arange(len(asked)), [len(x) for x in asked])
        out: list[tuple[str | None, bool]] = [(None, False)] * len(asked)
        if not flat or not len(self.keys):
            return out
        h = np.fromiter((xxhash.xxh64_intdigest(c) for c in flat), dtype=np.uint64, count=len(flat))
        at = np.searchsorted(self.keys, h)
        hits = np.flatnonzero(self.keys[np.minimum(at, len(self.keys) - 1)] == h)
        for i in hits.tolist():
            k, o = int(at[i]), int(owner[i])
            while out[o][0] is None and k < len(self.keys) and self.keys[k] == h[i]:
                if self.strings[self.ends[k] : self.ends[k + 1]].tobytes() == flat[i].encode():
                    out[o] = (flat[i], bool(self.block[k]))
                k += 1
        return out


@cache
def _opened(name: str) -> Digests:
    return Digests(SparkFiles.get(name))


def _judge(batches: Iterator[pa.RecordBatch], name: str, default: str) -> Iterator[pa.RecordBatch]:
    digests = _opened(name)
    for b in batches:
        parts = [split_url(u) for u in b.column(1).to_pylist()]
        found = digests.probe([digests.candidates(h, p) for h, p in parts])
        yield pa.RecordBatch.from_arrays(
            [b.column(0), pa.array([h for h, _ in parts], pa.string()), pa.array([p for _, p in parts], pa.string()), pa.array([r for r, _ in found], pa.string()), pa.array([default if r is None else "block" if x else "allow" for r, x in found], pa.string())],
            names=["page_id", "host", "path", "rule", "verdict"],
        )


def judge(pages: DataFrame, rules: list[tuple[str, str]], default: str = DEFAULT) -> DataFrame:
    """(page_id, host, path, rule, verdict) of every row of pages (page_id, url)."""
    folder = tempfile.mkdtemp(prefix="rules-")  # the driver serves it to executors, later ones too, until it ends
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    path = build(rules, folder)
    pages.sparkSession.sparkContext.addFile(path)
    name = os.path.basename(path)
    return pages.select(F.col("page_id").cast("long"), F.col("url").cast("string")).mapInArrow(lambda it: _judge(it, name, default), "page_id long, host string, path string, rule string, verdict string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"), RULES)


ORACLE = """
WITH u AS (
  SELECT page_id, CASE WHEN url LIKE '%://%' THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), s AS (
  SELECT page_id, regexp_extract(rest, '^[^/?#]*') AS host0, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u
), h AS (
  SELECT page_id, translate(host0, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, path FROM s
), rules(rule_host, rule_path, verdict) AS (
  VALUES ('org', '/', 'allow'), ('example.org', '/es/', 'block'), ('example.org', '/en/1', 'block'), ('com', '/fr/', 'allow'), ('com', '/de/', 'block')
), fit AS (
  SELECT page_id, rule_host || rule_path AS rule, verdict,
         row_number() OVER (PARTITION BY page_id ORDER BY length(rule_host || rule_path) DESC) AS k
  FROM h JOIN rules ON (host = rule_host OR suffix(host, '.' || rule_host)) AND starts_with(path, rule_path)
)
SELECT h.page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict
FROM h LEFT JOIN fit ON fit.page_id = h.page_id AND k = 1
"""
