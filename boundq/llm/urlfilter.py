"""URL filters (operator 1): a sorted digest array in mapped memory.

Rules are strings host/path. A rule fits a URL whose host is the rule's host or a subdomain of it and whose path starts
with the rule's path; the longest fitting rule gives the verdict, of equally long ones that with the longer host,
and block wins over allow for one rule given twice.

A store holds the sorted 64-bit xxhash digests of all rule hosts and of all rules, their full strings and verdicts in
one block of memory, which a Python worker maps once. The suffixes of all hosts of a batch are hashed and found by
one vectorised binary search; for hosts with rules, the path prefixes of the lengths that such rules have are probed
likewise; every hit is confirmed by comparing the full strings, so colliding digests do no harm. The scan is narrow.
The store is broadcast only where the rules, counted first, have at most ``max_block_bytes``. More rules than that are
joined instead, by digest and confirmed string: distinct hosts find the lengths of the rules of their suffixes, distinct
(host, path) pairs look up their prefixes of these lengths, and nothing of the rules comes to the driver or to every task.

A null URL and one without :// have an empty host and path and fit no rule. Repeated rows are judged alike. Columns
of the input that clash with the added ones (host, path, rule, verdict) are replaced.
"""

from __future__ import annotations

import mmap
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textscan
from .shared import durable

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def url_host(url: Column) -> Column:
    rest = F.when(F.locate("://", url) > 0, F.expr("substring(__url, locate('://', __url) + 3)"))
    return F.coalesce(F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), _UPPER, _LOWER), F.lit(""))


def with_host_and_path(pages: DataFrame, url_col: str) -> DataFrame:
    """Adds host (A-Z lower-cased) and path."""
    named = pages.withColumn("__url", F.col(url_col).cast("string"))
    rest = F.when(F.locate("://", F.col("__url")) > 0, F.expr("substring(__url, locate('://', __url) + 3)"))
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return named.withColumn("host", url_host(F.col("__url"))).withColumn("path", F.coalesce(path, F.lit(""))).drop("__url")


def digests(texts: Iterable[str]) -> np.ndarray:
    return np.fromiter((xxhash.xxh64_intdigest(t) for t in texts), np.uint64)


class RuleStore:
    """Sorted digests, strings and verdicts in one block of bytes."""

    def __init__(self, block: bytes):
        self.memory = mmap.mmap(-1, max(1, len(block)))
        self.memory.write(block)
        n_hosts, n_rules, n_lengths, _ = np.frombuffer(self.memory, np.int64, 4).tolist()
        at = 32

        def view(dtype, n):
            nonlocal at
            out = np.frombuffer(self.memory, dtype, n, at)
            at += out.nbytes
            return out

        self.hosts, self.host_lengths = view(np.uint64, n_hosts), view(np.int64, n_hosts + 1)
        self.rules, self.rule_text = view(np.uint64, n_rules), view(np.int64, n_rules + 1)
        self.lengths, self.blocked = view(np.int64, n_lengths), view(np.uint8, n_rules)
        self.base = at

    @staticmethod
    def pack(rules: Iterable[tuple[str, str]]) -> bytes:
        """rules: (host/path, allow or block)."""
        blocked: dict[str, bool] = {}
        for rule, verdict in rules:
            blocked[rule] = blocked.get(rule, False) or verdict == "block"
        lengths: dict[str, set[int]] = {}
        for rule in blocked:
            host = rule.split("/", 1)[0]
            lengths.setdefault(host, set()).add(len(rule) - len(host))
        hosts = sorted((xxhash.xxh64_intdigest(h), sorted(x)) for h, x in lengths.items())
        ranked = sorted((xxhash.xxh64_intdigest(r), r.encode(), b) for r, b in blocked.items())
        flat = [n for _, x in hosts for n in x]
        parts = [
            np.array([len(hosts), len(ranked), len(flat), 0], np.int64),
            np.array([h for h, _ in hosts], np.uint64),
            np.cumsum([0, *(len(x) for _, x in hosts)]).astype(np.int64),
            np.array([d for d, _, _ in ranked], np.uint64),
            np.cumsum([0, *(len(t) for _, t, _ in ranked)]).astype(np.int64),
            np.array(flat, np.int64),
            np.array([b for _, _, b in ranked], np.uint8),
        ]
        return b"".join(p.tobytes() for p in parts) + b"".join(t for _, t, _ in ranked)

    def _first(self, table: np.ndarray, wanted: np.ndarray) -> np.ndarray:
        """Place of each digest in the sorted array, -1 if absent."""
        if not len(table):
            return np.full(len(wanted), -1)
        at = np.minimum(np.searchsorted(table, wanted), len(table) - 1)
        return np.where(table[at] == wanted, at, -1)

    def _confirmed(self, at: int, text: bytes) -> int | None:
        """The rule's place from ``at`` on whose full string is ``text``."""
        digest = self.rules[at]
        while at < len(self.rules) and self.rules[at] == digest:
            if self.memory[self.base + self.rule_text[at] : self.base + self.rule_text[at + 1]] == text:
                return at
            at += 1
        return None

    def match(self, hosts: list[str], paths: list[str]) -> list[tuple[str, bool] | None]:
        """The longest fitting rule of each (host, path), and if it blocks."""
        names: dict[str, list[str]] = {}
        for h in set(hosts):
            parts = h.split(".")
            names[h] = [".".join(parts[i:]) for i in range(len(parts))] if h else []
        every = sorted({s for x in names.values() for s in x})
        place = dict(zip(every, self._first(self.hosts, digests(every)).tolist(), strict=True))
        row, host, text = [], [], []
        for i, (h, p) in enumerate(zip(hosts, paths, strict=True)):
            for s in names[h]:
                if (k := place[s]) >= 0:
                    for n in self._lengths(k):
                        if n <= len(p):
                            row.append(i)
                            host.append(len(s))
                            text.append(s + p[:n])
        best: list[tuple[int, int, int, str] | None] = [None] * len(hosts)
        for i, n, t, at in zip(row, host, text, self._first(self.rules, digests(text)).tolist(), strict=True):
            if at >= 0 and (found := self._confirmed(at, t.encode())) is not None:
                best[i] = max(best[i] or (0, 0, 0, ""), (len(t), n, found, t))
        return [None if b is None else (b[3], bool(self.blocked[b[2]])) for b in best]

    def _lengths(self, k: int) -> np.ndarray:
        """Path lengths for the host at ``k``, those of hosts with an equal digest among them."""
        end = k + 1
        while end < len(self.hosts) and self.hosts[end] == self.hosts[k]:
            end += 1
        return self.lengths[self.host_lengths[k] : self.host_lengths[end]]


@lru_cache(maxsize=4)
def _mapped(block: bytes) -> RuleStore:
    return RuleStore(block)


def _scan(block, schema: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = _mapped(block.value)
        for batch in batches:
            found = store.match(textscan.strings(batch, "host").to_pylist(), textscan.strings(batch, "path").to_pylist())
            new = [pa.array([f and f[0] for f in found], pa.string()), pa.array([f and ("block" if f[1] else "allow") for f in found], pa.string())]
            yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip([*batch.columns, *new], schema, strict=True)], schema=schema)

    return run


def _joined(named: DataFrame, rules: DataFrame) -> DataFrame:
    """Adds rule and verdict by joins on digests, each confirmed by the string."""
    strings = rules.groupBy("rule").agg(F.max((F.col("verdict") == "block").cast("int")).alias("blocked"))
    strings = durable(strings.withColumns({"rule_host": F.substring_index("rule", "/", 1), "digest": F.xxhash64("rule")}), "rules")
    lengths = durable(strings.select("rule_host", (F.char_length("rule") - F.char_length("rule_host")).alias("n")).distinct(), "lengths")
    labels = F.split("host", "[.]")
    tails = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    hosts = named.where("host <> ''").select("host").distinct().select("host", F.explode(tails).alias("rule_host"))
    near = durable(hosts.join(lengths, "rule_host"), "hosts")
    pairs = named.select("host", "path").distinct()
    wanted = pairs.join(near, "host").where(F.char_length("path") >= F.col("n"))
    wanted = wanted.select("host", "path", F.concat("rule_host", F.substring(F.col("path"), F.lit(1), F.col("n"))).alias("rule")).withColumn("digest", F.xxhash64("rule"))
    hits = wanted.join(strings, ["digest", "rule"])
    best = hits.groupBy("host", "path").agg(F.max(F.struct(F.char_length("rule").alias("n"), F.char_length("rule_host").alias("h"), "rule", "blocked")).alias("__best"))
    out = named.join(durable(best, "best"), ["host", "path"], "left")
    return out.select(*named.columns, F.col("__best.rule").alias("rule"), F.when(F.col("__best.blocked") == 1, "block").when(F.col("__best").isNotNull(), "allow").alias("verdict"))


def filter_urls(pages: DataFrame, rules: DataFrame | list[tuple[str, str]], *, url_col: str = "url", default: str = "allow", max_block_bytes: int = 64 << 20) -> DataFrame:
    """Adds host, path, rule (null if none fits) and verdict. rules: (host/path, allow or block), a list or a DataFrame."""
    from pyspark.sql.pandas.types import to_arrow_schema

    spark = pages.sparkSession
    named = with_host_and_path(pages.select(*[c for c in pages.columns if c not in ("host", "path", "rule", "verdict")]), url_col)
    if isinstance(rules, DataFrame):
        rules = rules.toDF("rule", "verdict")
        size = rules.agg(F.coalesce(F.sum(F.octet_length("rule") + 32), F.lit(0)).alias("n")).first()["n"]
        few = [tuple(r) for r in rules.collect()] if size <= max_block_bytes else None
    else:
        size = sum(len(r.encode()) + 32 for r, _ in rules)
        few = rules if size <= max_block_bytes else None
    if few is None:
        table = rules if isinstance(rules, DataFrame) else spark.createDataFrame(rules, "rule string, verdict string")
        out = _joined(named, table)
    else:
        schema = T.StructType([*named.schema.fields, T.StructField("rule", T.StringType()), T.StructField("verdict", T.StringType())])
        out = named.mapInArrow(_scan(spark.sparkContext.broadcast(RuleStore.pack(few)), to_arrow_schema(schema)), schema)
    return out.withColumn("verdict", F.coalesce("verdict", F.lit(default)))


#: The rules of the registered query.
RULES = [("net/", "block"), ("example.net/en/", "allow"), ("example.com/de/", "block"), ("org/fr/", "allow")]


def op1_url_filter(spark, sf_dir: str) -> DataFrame:
    """Host, path, longest fitting rule and verdict of every page's URL."""
    return filter_urls(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url"), RULES).select("page_id", "host", "path", "rule", "verdict")


OP1_SQL = """
WITH split AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), named AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM split
), rules(rule_host, rule_path, v) AS (
  VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow')
), best AS (
  SELECT page_id, arg_max(rule_host || rule_path, length(rule_host || rule_path)) AS rule, arg_max(v, length(rule_host || rule_path)) AS v
  FROM named JOIN rules ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path) GROUP BY page_id
)
SELECT n.page_id, n.host, n.path, b.rule, coalesce(b.v, 'allow') AS verdict FROM named n LEFT JOIN best b ON n.page_id = b.page_id
"""
