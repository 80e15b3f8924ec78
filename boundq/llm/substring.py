"""Substring dedup (operator 9): repeated-phrase automata.

A passage of ``window`` words that also starts in a document with a smaller id is removed, word for word.

1. Recurring phrases. One scan picks from every window of a document the ``phrase`` consecutive words with the smallest
   hash, so equal windows pick the same phrase. Neighbouring windows with the same pick form a span. Only
   (phrase, span) of each document are shuffled, a few hundredths of its windows.
2. Sources. Documents of one word sequence (by SHA-256) are one class, of which all but the first are removed whole. Of the
   others, a span that stands in two documents names the smallest id that has it as a source of its phrase. Where a phrase
   stands in different spans (passages that begin or end there, near-copies), its windows are looked up one by one,
   and each names its first document.
3. Passages. The texts of the sources are read once more and give, for the windows around these phrases, passages: runs of
   words, cut to at most ``piece`` windows.
4. Automata. Every document meets the passages of its sources. Each chunk of documents has one Aho-Corasick automaton, a
   shard of all phrases: those of the passages that its documents may share. All documents that are left stream
   through their shard's automaton, which locates the phrases' occurrences; at each, the document and the passage are
   compared byte by byte to either side, and words go where a whole window agrees with a source of a smaller id.

Hashes thus only propose; every removal (but that of whole copies) is confirmed on the words themselves. Sharding follows the
documents because every document through every phrase would be work of the square of the input. All steps combine
before they shuffle, a passage has a bounded length, and no group of documents that share one comes together in one
task.

Nulls and empty texts have no words. Texts shorter than a window keep all words. A row with a null id neither loses
words nor makes others lose any. Rows of equal id are one document. Columns that clash with added ones are replaced.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textscan
from .neardup import _lists
from .shared import durable

_PLACE = np.uint64((1 << 28) - 1)
_U = np.uint64


class Windows:
    """Windows of a chunk: their hashes, the phrase each one picks, and the spans."""

    def __init__(self, c: textscan.Chunk, window: int, phrase: int):
        c.words(textscan.NON_SPACE)
        self.c, self.window, self.phrase = c, window, phrase
        self.h = c.hashes()
        self.g = textscan.windows(self.h, phrase)
        self.w = textscan.windows(self.h, window)
        self.at = np.flatnonzero(c.left()[: len(self.w)] >= window)  # first words of the windows inside a document
        if not len(self.at):
            self.pick = self.lo = self.hi = self.at
            self.span = np.zeros(0, np.uint64)
            return
        low, span, width = (self.g & ~_PLACE) | np.arange(len(self.g), dtype=np.uint64), 1, window - phrase + 1
        while span * 2 <= width:
            low = np.minimum(low[:-span], low[span:])
            span *= 2
        rest = width - span
        low = np.minimum(low[: len(low) - rest], low[rest:]) if rest else low
        self.pick = (low[self.at] & _PLACE).astype(np.int64)
        edge = np.flatnonzero(np.concatenate(([True], self.pick[1:] != self.pick[:-1])))
        self.lo, self.hi = edge, np.append(edge[1:], len(self.at)) - 1  # first and last window of each span, in self.at
        a, b = self.at[self.lo], self.at[self.hi]
        self.span = textscan.mix(self.w[a] * _U(0x9E3779B97F4A7C15) + textscan.mix(self.w[b]) + (b - a).astype(np.uint64))


def joined(c: textscan.Chunk, keep: np.ndarray) -> list[bytes]:
    """The kept words of each document, joined by one space."""
    mask = np.zeros(c.size + 1, np.int8)
    kept = np.flatnonzero(keep)
    mask[c.starts[kept]] += 1
    np.add.at(mask, c.ends[kept], -1)
    mask = np.cumsum(mask, dtype=np.int8)[: c.size].astype(bool)
    out = c.data[: c.size].copy()
    doc = np.searchsorted(c.first, kept, side="right") - 1
    more = kept[:-1][doc[1:] == doc[:-1]]  # kept words after which another follows in the document
    mask[c.ends[more]] = True
    out[c.ends[more]] = 32
    cut = np.concatenate(([0], np.cumsum(mask)))[c.offs]
    body = out[mask].tobytes()
    return [body[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]


def _phrases(id_col: str, text_col: str, window: int, phrase: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(batch.schema.get_field_index(id_col))
            for c in textscan.chunks(textscan.strings(batch, text_col), lower=False):
                s = Windows(c, window, phrase)
                cut = np.searchsorted(s.at[s.lo] if len(s.lo) else s.lo, c.first)
                phrases, spans = s.g[s.pick[s.lo]].view(np.int64) if len(s.lo) else np.zeros(0, np.int64), s.span.view(np.int64)
                part = lambda x: _lists([x[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)])  # noqa: B023, E731
                sha = [hashlib.sha256(x).digest() for x in joined(c, np.ones(len(s.h), bool))]
                yield pa.RecordBatch.from_arrays([ids.slice(c.lo, c.n), pa.array(np.diff(c.first), pa.int64()), pa.array(sha, pa.binary()), part(phrases), part(spans)], names=["id", "n_words", "sha", "phrases", "spans"])

    return run


def _listed(s: Windows, c: textscan.Chunk, listed: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Document of each window, and if its pick is one of the phrases listed for the document."""
    doc = np.searchsorted(c.first, s.at, side="right") - 1
    hit = np.zeros(len(s.at), bool)
    picked = s.g[s.pick].view(np.int64)
    for d in np.unique(doc):
        a, b = np.searchsorted(doc, [d, d + 1])
        hit[a:b] = np.isin(picked[a:b], listed[c.lo + int(d)].values.to_numpy(zero_copy_only=False))
    return doc, hit


def _open_windows(window: int, phrase: int):
    """(w, p, id) of every window that picks one of the document's listed phrases."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, listed = batch.column(0), batch.column(2)
            for c in textscan.chunks(textscan.strings(batch, batch.schema.names[1]), lower=False):
                s = Windows(c, window, phrase)
                if len(s.at):
                    doc, hit = _listed(s, c, listed)
                    yield pa.RecordBatch.from_arrays([pa.array(s.w[s.at[hit]].view(np.int64)), pa.array(s.g[s.pick[hit]].view(np.int64)), ids.take(pa.array(doc[hit] + c.lo))], names=["w", "p", "id"])

    return run


def _passages(window: int, phrase: int, piece: int):
    """(source, place, passage, phrases): the words around the document's listed phrases, in pieces of whole windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, listed = batch.column(0), batch.column(2)
            for c in textscan.chunks(textscan.strings(batch, batch.schema.names[1]), lower=False):
                s = Windows(c, window, phrase)
                if not len(s.at):
                    continue
                doc, hit = _listed(s, c, listed)
                some = np.flatnonzero(hit)
                bare = joined(c, np.ones(len(s.h), bool))
                ends = np.concatenate(([0], np.cumsum(c.ends - c.starts + 1)))  # of the words, each with its space
                rows, places, texts, phrases = [], [], [], []
                for run_ in np.split(some, np.flatnonzero((np.diff(some) > 1) | (np.diff(doc[some]) > 0)) + 1):
                    for lo in range(0, len(run_), piece):
                        part = run_[lo : lo + piece]
                        d, a, b = int(doc[part[0]]), int(s.at[part[0]]), int(s.at[part[-1]]) + window
                        base = ends[c.first[d]]
                        rows.append(c.lo + d)
                        places.append(a - int(c.first[d]))
                        texts.append(bare[d][ends[a] - base : ends[b] - base - 1].decode())
                        phrases.append(np.unique(s.g[s.pick[part]].view(np.int64)))
                if rows:
                    yield pa.RecordBatch.from_arrays([ids.take(pa.array(rows)), pa.array(places, pa.int64()), pa.array(texts, pa.string()), _lists(phrases)], names=["source", "place", "passage", "phrases"])

    return run


class Automaton:
    """The phrases of some passages, as one Aho-Corasick automaton over bytes.

    Texts are words with single spaces between and around them. They are looked at as Latin-1, one character a byte.
    """

    def __init__(self, passages: list[bytes], window: int, phrase: int):
        self.window, self.passages = window, [np.frombuffer(b" " + p + b" ", np.uint8) for p in passages]
        self.tree = ahocorasick.Automaton()
        spots: dict[bytes, list[tuple[int, int]]] = {}
        for c in textscan.chunks(pa.array([p.decode() for p in passages], pa.string()), lower=False):
            s = Windows(c, window, phrase)
            picks = np.unique(s.pick)
            doc = np.searchsorted(c.first, picks, side="right") - 1
            for q, d in zip(picks.tolist(), doc.tolist(), strict=True):
                at = int(c.starts[q] - c.offs[d])  # the space before the phrase
                text = self.passages[c.lo + d][at : at + int(c.ends[q + phrase - 1] - c.starts[q]) + 2].tobytes()
                spots.setdefault(text, []).append((c.lo + d, at))
        for text, where in spots.items():
            self.tree.add_word(text.decode("latin-1"), (len(text), where))
        self.tree.make_automaton()

    def covered(self, body: bytes, allowed) -> list[tuple[int, int]]:
        """Byte ranges of the text (a space before each word counts as its start) that agree with an allowed passage for a window or more."""
        text = b" " + body + b" "
        raw, seen, out = np.frombuffer(text, np.uint8), {}, []
        for end, (size, where) in self.tree.iter(text.decode("latin-1")) if len(self.tree) else ():
            at = end - size + 1
            for k, start in where:
                if not allowed(k) or seen.get((k, at - start), -1) >= end:
                    continue
                lo, hi = self._agreeing(raw, at, end + 1, self.passages[k], start)
                seen[k, at - start] = hi - 1
                spaces = np.flatnonzero(raw[lo:hi] == 32)
                if len(spaces) > self.window:
                    out.append((lo + int(spaces[0]), lo + int(spaces[-1])))
        return out

    @staticmethod
    def _agreeing(a: np.ndarray, lo: int, hi: int, b: np.ndarray, start: int) -> tuple[int, int]:
        """The range of ``a`` around lo..hi, which stands at ``start`` in b, in which both have the same bytes."""
        shift = start - lo
        back = min(lo, start)
        off = np.flatnonzero(a[lo - back : lo] != b[start - back : start])
        low = lo - back + (int(off[-1]) + 1 if len(off) else 0)
        ahead = min(len(a) - hi, len(b) - hi - shift)
        off = np.flatnonzero(a[hi : hi + ahead] != b[hi + shift : hi + shift + ahead])
        return low, hi + (int(off[0]) if len(off) else ahead)


def _locate(window: int, phrase: int, with_text: bool):
    """(id, n_words, n_removed, sha, rest): every document through the automaton of its chunk; rest is null where no word goes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, given = batch.column(0), batch.column(2)
            for c in textscan.chunks(textscan.strings(batch, batch.schema.names[1]), lower=False):
                c.words(textscan.NON_SPACE)
                n = len(c.starts)
                bare = joined(c, np.ones(n, bool))
                names = ids.slice(c.lo, c.n).to_pylist()
                table: dict[tuple, None] = {}
                for listed in given.slice(c.lo, c.n).to_pylist():
                    table.update(((x["source"], x["passage"]), None) for x in listed or ())
                sources = [x[0] for x in table]
                automaton = Automaton([x[1].encode() for x in table], window, phrase)
                cover = np.zeros(n + 1, np.int64)
                for d in range(c.n):
                    a, b = int(c.first[d]), int(c.first[d + 1])
                    if names[d] is None or b - a < window:
                        continue
                    found = automaton.covered(bare[d], lambda k, own=names[d]: sources[k] < own)
                    if found:
                        starts = np.concatenate(([0], np.cumsum(c.ends[a:b] - c.starts[a:b] + 1)))  # places of the words in the text
                        lo, hi = (a + np.searchsorted(starts, x) for x in zip(*found, strict=True))
                        np.add.at(cover, lo, 1)
                        np.add.at(cover, hi, -1)
                keep = np.cumsum(cover)[:-1] == 0
                removed = np.diff(np.concatenate(([0], np.cumsum(~keep)))[c.first])
                rest = joined(c, keep)
                cols = [ids.slice(c.lo, c.n), pa.array(np.diff(c.first), pa.int64()), pa.array(removed, pa.int64()), pa.array([hashlib.sha256(x).digest() for x in rest], pa.binary())]
                cols += [pa.array([x.decode() if r else None for x, r in zip(rest, removed.tolist(), strict=True)], pa.string())] if with_text else []
                yield pa.RecordBatch.from_arrays(cols, names=["id", "n_words", "n_removed", "sha", "rest"][: len(cols)])

    return run


def repeated_words(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", window: int = 50, phrase: int = 8, piece: int = 350, with_text: bool = False) -> DataFrame:
    """(id, n_words, n_removed, kept_sha256) for each row; with_text adds kept_text, null where no word is removed."""
    if not 0 < phrase < window:
        raise ValueError("a phrase is shorter than a window")
    kind = docs.schema[id_col].dataType.simpleString()
    texts = docs.select(F.col(id_col).alias("id"), text_col)
    ddl = f"id {kind}, n_words long, sha binary, phrases array<long>, spans array<long>"
    scanned = durable(docs.select(id_col, text_col).mapInArrow(_phrases(id_col, text_col, window, phrase), ddl), "phrases")
    long = scanned.where(F.col("id").isNotNull() & (F.col("n_words") >= window))
    classes = durable(long.groupBy("sha").agg(F.min("id").alias("first"), F.max("id").alias("last")).where("first < last"), "classes")
    copies = durable(long.select("id", "sha").join(classes, "sha").where("id > first").select("id").distinct(), "copies")
    alone = long.join(copies, "id", "left_anti")
    met = alone.select("id", F.inline(F.arrays_zip("phrases", "spans")))
    spans = durable(met.groupBy("phrases", "spans").agg(F.min("id").alias("first"), F.max("id").alias("last")), "spans")
    by_phrase = spans.groupBy("phrases").agg(F.count(F.lit(1)).alias("n"), F.min("first").alias("a"), F.max("last").alias("b")).where("n > 1 and a < b")
    mixed = spans.join(by_phrase.select("phrases"), "phrases").select(F.col("first").alias("id"), "phrases")
    mixed = mixed.groupBy("id").agg(F.collect_set("phrases").alias("listed"))
    open_windows = texts.join(mixed, "id").select("id", text_col, "listed").mapInArrow(_open_windows(window, phrase), f"w long, p long, id {kind}")
    open_windows = durable(open_windows, "windows")
    shared = open_windows.groupBy("w").agg(F.min("id").alias("first"), F.max("id").alias("last")).where("first < last").select("w", "first")
    shared = durable(shared, "shared")  # joins of stored tables are split where one window is in very many documents
    by_window = open_windows.join(shared, "w").where("id > first").select("id", "p", F.col("first").alias("source"))
    repeated = durable(spans.where("first < last").select("phrases", "spans", "first"), "repeated")
    by_span = met.join(repeated, ["phrases", "spans"]).where("id > first").select("id", F.col("phrases").alias("p"), F.col("first").alias("source"))
    wanted = durable(by_window.unionByName(by_span).distinct(), "wanted")
    sources = wanted.groupBy(F.col("source").alias("id")).agg(F.collect_set("p").alias("listed"))
    passages = texts.join(sources, "id").select("id", text_col, "listed").mapInArrow(_passages(window, phrase, piece), f"source {kind}, place long, passage string, phrases array<long>")
    passages = durable(passages, "passages")
    where = durable(passages.select("source", "place", F.explode("phrases").alias("p")), "places")
    meets = durable(wanted.join(where, ["source", "p"]).select("id", "source", "place").distinct(), "meets")
    given = meets.join(passages.select("source", "place", "passage"), ["source", "place"]).groupBy("id").agg(F.collect_list(F.struct("source", "passage")).alias("given"))
    given = durable(given, "given")
    left = texts.join(copies, "id", "left_anti").join(given, "id", "left").select("id", text_col, "given")
    out = f"id {kind}, n_words long, n_removed long, sha binary" + ", rest string" * with_text
    cut = left.mapInArrow(_locate(window, phrase, with_text), out)
    nothing = [F.lit(hashlib.sha256(b"").digest()).alias("sha")] + [F.lit("").alias("rest")] * with_text
    whole = scanned.join(copies, "id").select("id", "n_words", F.col("n_words").alias("n_removed"), *nothing)
    result = cut.unionByName(whole)
    return result.select(F.col("id").alias(id_col), "n_words", "n_removed", F.lower(F.hex("sha")).alias("kept_sha256"), *[F.col("rest").alias("kept_text")] * with_text)


def drop_repeated_passages(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``docs`` without repeated passages: where words go, the rest is joined by single spaces; documents of which nothing is left go."""
    found = repeated_words(docs, id_col=id_col, text_col=text_col, with_text=True, **options).where("n_removed > 0")
    new = found.select(id_col, F.col("kept_text").alias("__kept")).dropDuplicates([id_col])
    out = docs.join(new, id_col, "left").where("__kept is null or __kept <> ''")
    return out.withColumn(text_col, F.coalesce("__kept", text_col)).select(*docs.columns)


def op9_substring_dedup(spark, sf_dir: str) -> DataFrame:
    """Words left when each window of 50 words stays in the first document only."""
    return repeated_words(spark.read.parquet(f"{sf_dir}/documents.parquet"))
