"""Benchmark decontamination (operator 4).

The n-grams of the benchmark's texts, normalised to lower-case words, form a hash set that is broadcast; every
document is scanned once with all windows of its words, hits are verified word by word, and spans or whole
documents are removed. The scan is narrow: no shuffle. What is broadcast has a checked size: a benchmark of more
than ``max_block_bytes`` is taken in blocks of that size, each with a scan of its own, and the hit spans of
earlier blocks travel with the rows, so results are the same for any block size. Blocks are chained, so a benchmark of
many blocks holds as many workers and broadcasts per task: it is meant for benchmarks of up to some ten blocks.

Nulls and empty texts have no words and no hits. An item of fewer words than a window is one window of its own
length; an item without words is never found. Equal items are all reported. Columns of the input that clash with
the added ones (``n_words``, ``n_hit``, ``n_items``, ``items``, ``spans``) are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textscan

ADDED = ["n_words", "n_hit", "n_items", "items", "spans"]
_SPANS = T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())]))


class NgramIndex:
    """Windows of benchmark items: for each window length, sorted hashes and the words behind them."""

    def __init__(self, items: list[tuple[object, str | None]], width: int):
        self.width, self.items = width, [str(i) for i, _ in items]
        texts = pa.array([t for _, t in items], pa.large_string())
        found: dict[int, dict[int, dict[tuple[bytes, ...], set[int]]]] = {}
        for c in textscan.chunks(texts, lower=True):
            c.words(textscan.WORDS)
            h = c.hashes()
            for d in range(c.n):
                a, b = int(c.first[d]), int(c.first[d + 1])
                size = min(width, b - a)
                if not size:
                    continue
                for k, x in enumerate(textscan.windows(h[a:b], size)):
                    phrase = tuple(c.word(i) for i in range(a + k, a + k + size))
                    found.setdefault(size, {}).setdefault(int(x), {}).setdefault(phrase, set()).add(c.lo + d)
        self.tables = {m: (np.sort(np.fromiter(t, np.uint64, len(t))), t) for m, t in found.items()}

    def find(self, c: textscan.Chunk, h: np.ndarray) -> Iterator[tuple[int, int, set[int]]]:
        """(first word, words, items) of every verified occurrence in the chunk."""
        left = c.left()
        for m, (keys, table) in self.tables.items():
            w = textscan.windows(h, m)
            if not len(w):
                continue
            at = np.minimum(np.searchsorted(keys, w), len(keys) - 1)
            for i in np.flatnonzero((keys[at] == w) & (left[: len(w)] >= m)):
                hit = table[int(w[i])].get(tuple(c.word(k) for k in range(i, i + m)))
                if hit:
                    yield int(i), m, hit


def _blocks(benchmark: DataFrame, id_col: str, text_col: str, max_block_bytes: int) -> Iterator[list]:
    block, size = [], 0
    for row in benchmark.select(id_col, text_col).toLocalIterator():
        n = len((row[1] or "").encode())
        if block and size + n > max_block_bytes:
            yield block
            block, size = [], 0
        block.append((row[0], row[1]))
        size += n
    if block:
        yield block


def _without(raw: bytes, c: textscan.Chunk, d: int, spans: list[dict]) -> str:
    """The d-th text of the chunk without the words of the spans, and without what stands between two of a span's words."""
    base, first, parts, last = int(c.offs[d]), int(c.first[d]), [], 0
    for s in spans:
        parts.append(raw[last : int(c.starts[first + s["start"]]) - base])
        last = int(c.ends[first + s["end"] - 1]) - base
    return b"".join([*parts, raw[last:]]).decode()


def _scanner(index: Broadcast, text_col: str, keep: list[str], schema: pa.Schema, drop_above: float | None = None):
    """Adds words, items and spans; with ``drop_above`` instead cuts the spans from the texts and drops documents with a larger share of hit words."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ngrams = index.value
        for batch in batches:
            col = {n: i for i, n in enumerate(batch.schema.names)}
            before = batch.column(col["__spans"]).to_pylist() if "__spans" in col else None
            seen = batch.column(col["__items"]).to_pylist() if "__items" in col else None
            n_words, spans, items = [], [], []
            texts = textscan.strings(batch, text_col)
            rest, left = texts.to_pylist() if drop_above is not None else [], []
            for c in textscan.chunks(texts, lower=True):
                c.words(textscan.WORDS)
                n_words.append(np.diff(c.first))
                cover = np.zeros(len(c.starts) + 1, np.int32)
                own: dict[int, set[int]] = {}
                doc = None
                for i, m, hit in ngrams.find(c, c.hashes()):
                    cover[i] += 1
                    cover[i + m] -= 1
                    doc = c.doc_of_word() if doc is None else doc
                    own.setdefault(int(doc[i]), set()).update(hit)
                inside = np.cumsum(cover)[:-1] > 0
                for d in range(c.n):
                    a, b = int(c.first[d]), int(c.first[d + 1])
                    hits = inside[a:b]
                    for s in before[c.lo + d] if before else ():
                        hits[s["start"] : s["end"]] = True
                    edge = np.flatnonzero(np.diff(np.concatenate(([0], hits.view(np.int8), [0])))) if hits.any() else ()
                    spans.append([{"start": int(s), "end": int(e)} for s, e in zip(edge[::2], edge[1::2], strict=True)])
                    old = seen[c.lo + d] if seen else []
                    items.append(sorted(set(old) | {ngrams.items[k] for k in own.get(d, ())}))
                    if drop_above is not None:
                        left.append(int(hits.sum()) <= (b - a) * drop_above)
                        if left[-1] and spans[-1]:
                            rest[c.lo + d] = _without(rest[c.lo + d].encode(), c, d, spans[-1])
            if drop_above is not None:
                cols = [pa.array(rest, f.type) if f.name == text_col else batch.column(col[f.name]).cast(f.type) for f in schema]
                yield pa.RecordBatch.from_arrays(cols, schema=schema).filter(pa.array(left, pa.bool_()))
                continue
            cols = [batch.column(col[n]) for n in keep]
            cols.append(pa.array(np.concatenate(n_words) if n_words else [], pa.int64()))
            cols += [pa.array(items, pa.list_(pa.string())), pa.array(spans, schema.field("__spans").type)]
            yield pa.RecordBatch.from_arrays([x.cast(f.type) for x, f in zip(cols, schema, strict=True)], schema=schema)

    return scan


def _scanned(docs: DataFrame, benchmark: DataFrame, keep: list[str], text_col: str, item_id_col: str, item_text_col: str, width: int, max_block_bytes: int, drop_above: float | None = None) -> DataFrame:
    """One scan for each block of the benchmark; the last one cuts if ``drop_above`` is given."""
    from pyspark.sql.pandas.types import to_arrow_schema

    out = docs.select(*keep)
    plain = out.schema
    schema = T.StructType([*plain.fields, T.StructField("__n_words", T.LongType()), T.StructField("__items", T.ArrayType(T.StringType())), T.StructField("__spans", _SPANS)])
    blocks = _blocks(benchmark, item_id_col, item_text_col, max_block_bytes)
    block = next(blocks, [])  # an empty benchmark is one empty block
    while block is not None:
        after = next(blocks, None)
        cut = drop_above if after is None else None
        to = plain if cut is not None else schema
        index = docs.sparkSession.sparkContext.broadcast(NgramIndex(block, width))
        out, block = out.mapInArrow(_scanner(index, text_col, keep, to_arrow_schema(to), cut), to), after
    return out


def find_contamination(docs: DataFrame, benchmark: DataFrame, *, text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text", width: int = 10, max_block_bytes: int = 8 << 20) -> DataFrame:
    """Adds n_words, n_hit (words inside occurrences), n_items, items (sorted ids as strings) and spans (word ranges)."""
    keep = [c for c in docs.columns if c not in ADDED]
    out = _scanned(docs, benchmark, keep, text_col, item_id_col, item_text_col, width, max_block_bytes)
    n_hit = F.aggregate("__spans", F.lit(0).cast("long"), lambda a, s: a + s["end"] - s["start"])
    return out.select(*keep, F.col("__n_words").alias("n_words"), n_hit.alias("n_hit"), F.size("__items").cast("long").alias("n_items"), F.col("__items").alias("items"), F.col("__spans").alias("spans"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, *, remove: str = "spans", drop_above: float = 0.5, text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text", width: int = 10, max_block_bytes: int = 8 << 20) -> DataFrame:
    """Documents without benchmark passages, in the columns of ``docs``.

    remove="spans" cuts the hit words, in the scan that finds them, and drops a document only when more than ``drop_above``
    of its words are hit; remove="documents" drops every document with a hit.
    """
    if remove not in ("spans", "documents"):
        raise ValueError(f"remove: spans or documents, not {remove!r}")
    keep = [c for c in docs.columns if c not in ADDED]
    if remove == "documents":
        found = find_contamination(docs, benchmark, text_col=text_col, item_id_col=item_id_col, item_text_col=item_text_col, width=width, max_block_bytes=max_block_bytes)
        return found.where("n_hit = 0").select(*keep)
    return _scanned(docs, benchmark, keep, text_col, item_id_col, item_text_col, width, max_block_bytes, drop_above)


def op4_decontamination(spark, sf_dir: str) -> DataFrame:
    """Per document: words, words inside benchmark windows, and the items found."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found = find_contamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))
