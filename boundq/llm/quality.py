"""Quality rules (operator 6): divergence of a document's histograms from its language's reference.

Two histograms describe a text: its characters by class, and its words over the language's most common words
(plus one bucket for all others). A language's reference is, for each class, the median of its share over all of the
language's documents (junk among them hardly moves it), and the word counts over all of them. Languages with fewer
than ``min_reference_words`` words or less than ``min_reference_share`` of all words, and documents without a language,
use what all documents give together; so there are at most 1 / ``min_reference_share`` references, whatever stands in
the language column. The verdict is the Jensen-Shannon distance (square root of the divergence, base 2) of each histogram
against a limit; texts with fewer than ``min_words`` words are too short for it and pass on the base rules alone. The
limit of the words is the median of the language's own distances plus ``word_deviations`` times their median deviation
from it, over all documents with ``min_words`` words. Short texts scatter more, so the limits are widened by
``slack_words`` and ``word_slack_words`` divided by the number of words.

Words are told apart by 64-bit hashes of their bytes, whatever their length. Nulls and empty texts have no words and fail
the base rule. Rows stay as they are, repeated rows included; columns of the input that clash with the added ones are
replaced.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import textscan
from .shared import durable

ADDED = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "char_distance", "word_distance", "base_failed", "kept"]
#: The symbols of the base rule.
SYMBOLS = b"#*$%&|<>"
N_CLASSES = 9
#: Steps in which shares of classes are counted for their medians.
BINS = 2000

_CLASS = np.full(256, 8, np.uint8)  # control and other ASCII
_CLASS[97:123] = 0
_CLASS[65:91] = 1
_CLASS[48:58] = 2
_CLASS[[9, 10, 11, 12, 13, 32]] = 3
_CLASS[list(b".,;:'\"-()")] = 4
_CLASS[list(b"!?")] = 5
_CLASS[list(SYMBOLS)] = 6
_CLASS[192:256] = 7  # first byte of a character beyond ASCII
_CLASS[128:192] = 255  # later bytes count for nothing
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(SYMBOLS)] = True


def _class_counts(c: textscan.Chunk, data: np.ndarray) -> np.ndarray:
    kind = _CLASS[data[: c.size]]
    real = kind != 255
    doc = np.repeat(np.arange(c.n), np.diff(c.offs))
    return np.bincount(doc[real] * N_CLASSES + kind[real], minlength=c.n * N_CLASSES).reshape(c.n, N_CLASSES)


class _Counts:
    """Sums of (key, n) for each language, folded as they grow and handed out when many languages are held."""

    def __init__(self, kind: str):
        self.kind, self.held = kind, {}

    def add(self, lang: str, keys: np.ndarray, n: np.ndarray) -> None:
        parts = self.held.setdefault(lang, [])
        parts.append((keys, n))
        if len(parts) > 16:
            self.held[lang] = [self._folded(parts)]

    @staticmethod
    def _folded(parts: list) -> tuple[np.ndarray, np.ndarray]:
        keys, counts = (np.concatenate(x) for x in zip(*parts, strict=True))
        keys, where = np.unique(keys, return_inverse=True)
        return keys, np.bincount(where, weights=counts, minlength=len(keys)).astype(np.int64)

    def out(self) -> Iterator[pa.RecordBatch]:
        for lang, parts in self.held.items():
            keys, n = self._folded(parts)
            for i in range(0, len(keys), 100_000):
                yield _rows(lang, self.kind, keys[i : i + 100_000].view(np.int64), n[i : i + 100_000])
        self.held = {}


def _statistics(text_col: str, lang_col: str):
    """Per task: for each language how many documents have a class share (key = class and step), and its words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classes, words, total = _Counts("class"), _Counts("word"), _Counts("total")
        for batch in batches:
            langs = _langs(batch, lang_col)
            for c in textscan.chunks(textscan.strings(batch, text_col), lower=False):
                per_doc = _class_counts(c, c.data)
                c.data = textscan.LOWER[c.data]
                c.words(textscan.WORDS)
                keys, doc, n_words = c.hashes(), c.doc_of_word(), np.diff(c.first)
                names = np.array([langs[c.lo + d] or "" for d in range(c.n)], object)
                for lang in set(names):
                    mine = names == lang
                    some = mine & (n_words > 0)
                    step = per_doc[some] * BINS // np.maximum(per_doc[some].sum(axis=1, keepdims=True), 1) + np.arange(N_CLASSES) * (BINS + 1)
                    classes.add(lang, *np.unique(step.reshape(-1), return_counts=True))
                    words.add(lang, *np.unique(keys[mine[doc]], return_counts=True))
                    total.add(lang, np.zeros(1, np.int64), np.array([int(n_words[mine].sum())]))
                if len(total.held) > 256:
                    for held in (classes, words, total):
                        yield from held.out()
        for held in (classes, words, total):
            yield from held.out()

    return run


def _rows(lang: str, kind: str, keys: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
    m = len(keys)
    return pa.RecordBatch.from_arrays([pa.array([lang] * m, pa.string()), pa.array([kind] * m, pa.string()), pa.array(keys.astype(np.int64)), pa.array(n.astype(np.int64))], names=["lang", "kind", "key", "n"])


def language_references(docs: DataFrame, *, text_col: str = "text", lang_col: str = "lang", common_share: float = 0.002, min_reference_words: int = 2000, min_reference_share: float = 0.001) -> DataFrame:
    """(lang, kind, key, n): class shares, word totals and common words of each large language and, as "", of all rows.

    A word is common if it is at least ``common_share`` of its language's words; so there are at most 1 / common_share.
    """
    langs = F.col(lang_col) if lang_col in docs.columns else F.lit(None).cast("string").alias(lang_col)
    counts = docs.select(text_col, langs).mapInArrow(_statistics(text_col, lang_col), "lang string, kind string, key long, n long")
    summed = durable(counts.groupBy("lang", "kind", "key").agg(F.sum("n").alias("n")), "counts")
    every = summed.groupBy("kind", "key").agg(F.sum("n").alias("n")).select(F.lit("").alias("lang"), "kind", "key", "n")
    all_words = summed.where("kind = 'total'").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    totals = summed.where("kind = 'total' and lang <> ''").where(F.col("n") >= max(min_reference_words, math.ceil(min_reference_share * all_words)))
    large = totals.select("lang", F.col("n").alias("__total"))
    own = summed.join(F.broadcast(large), "lang")  # at most 1 / min_reference_share languages
    both = own.unionByName(every.withColumn("__total", F.lit(all_words).cast("long")))
    return both.where((F.col("kind") != "word") | (F.col("n") >= F.col("__total") * common_share)).drop("__total")


class References:
    """What the scan of documents needs: a few numbers for each language."""

    def __init__(self, rows: list):
        by: dict[str, dict[str, dict[int, int]]] = {}
        for lang, kind, key, n in rows:
            by.setdefault(lang, {}).setdefault(kind, {})[key] = n
        self.every = self._one(by.pop("", {}))
        self.langs = {k: self._one(v) for k, v in by.items()}

    @staticmethod
    def _one(kinds: dict[str, dict[int, int]]):
        shares = np.zeros((N_CLASSES, BINS + 1))
        for key, n in kinds.get("class", {}).items():
            shares[divmod(key, BINS + 1)] = n
        half = shares.sum(axis=1, keepdims=True) / 2
        classes = (np.cumsum(shares, axis=1) < np.maximum(half, 0.5)).sum(axis=1) * 1.0
        table = kinds.get("word", {})
        keys = np.array(list(table), np.int64).view(np.uint64)
        order = np.argsort(keys)
        n = np.array(list(table.values()), float)[order]
        total = max(sum(kinds.get("total", {}).values()), n.sum(), 1.0)
        return classes / max(classes.sum(), 1.0), keys[order], np.append(n, total - n.sum()) / total


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distance (0 to 1) of each row of p to q; rows sum to 1."""
    m = (p + q) / 2

    def kl(a):
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(a > 0, a * np.log2(a / m), 0.0).sum(axis=-1)

    return np.sqrt(np.clip((kl(p) + kl(np.broadcast_to(q, p.shape))) / 2, 0, 1))


def _distances(c: textscan.Chunk, langs: list, known: References, classes: bool) -> tuple[np.ndarray, ...]:
    """Number of words, name of the reference ("" for that of all languages) and both distances of each document."""
    per_doc = _class_counts(c, c.data) if classes else None
    c.data = textscan.LOWER[c.data]
    c.words(textscan.WORDS)
    keys, doc, n_words = c.hashes(), c.doc_of_word(), np.diff(c.first)
    char_d, word_d = np.zeros(c.n), np.zeros(c.n)
    names = np.array([x if (x := langs[c.lo + d]) in known.langs else "" for d in range(c.n)], object)
    for name in set(names):
        ref_class, ref_keys, ref_words = known.langs.get(name, known.every)
        mine = np.flatnonzero((names == name) & (n_words > 0))
        if not len(mine):
            continue
        k = len(ref_keys)
        counts = np.zeros((c.n, k + 1))
        if k:
            place = np.minimum(np.searchsorted(ref_keys, keys), k - 1)
            hit = ref_keys[place] == keys
            counts[:, :k] = np.bincount(doc[hit] * k + place[hit], minlength=c.n * k).reshape(c.n, k)
        counts[:, k] = n_words - counts.sum(axis=1)
        if classes:
            char_d[mine] = js_distance(per_doc[mine] / np.maximum(per_doc[mine].sum(axis=1, keepdims=True), 1), ref_class)
        word_d[mine] = js_distance(counts[mine] / n_words[mine, None], ref_words)
    return n_words, names, char_d, word_d


def _langs(batch: pa.RecordBatch, lang_col: str) -> list:
    return textscan.strings(batch, lang_col).to_pylist() if lang_col in batch.schema.names else [None] * batch.num_rows


def _spread(refs, text_col: str, lang_col: str, min_words: int):
    """Per task: for each reference how many documents have a word distance, in steps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        steps: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = _langs(batch, lang_col)
            for c in textscan.chunks(textscan.strings(batch, text_col), lower=False):
                n_words, names, _, word_d = _distances(c, langs, refs.value, False)
                for name in set(names):
                    some = word_d[(names == name) & (n_words >= max(min_words, 1))]
                    steps[name] = steps.get(name, 0) + np.bincount((some * BINS).astype(np.int64), minlength=BINS + 1)
        for name, counts in steps.items():
            at = np.flatnonzero(counts)
            yield _rows(name, "distance", at, counts[at])

    return run


def word_limits(rows: list, deviations: float) -> dict[str, float]:
    """By reference: median of the word distances plus so many median deviations, from (name, step, n)."""
    by: dict[str, dict[int, int]] = {}
    for name, step, n in rows:
        by.setdefault(name, {})[step] = n

    def middle(table: dict[int, int]) -> int:
        keys = sorted(table)
        seen = np.cumsum([table[k] for k in keys])
        return keys[int(np.searchsorted(seen, seen[-1] / 2))]

    out = {}
    for name, table in by.items():
        centre, off = middle(table), {}
        for step, n in table.items():
            off[abs(step - centre)] = off.get(abs(step - centre), 0) + n
        out[name] = (centre + 0.5 + deviations * max(middle(off), 1)) / BINS
    return out


def _judge(refs, text_col: str, lang_col: str, keep: list[str], schema: pa.Schema, rule: dict):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: References = refs.value
        for batch in batches:
            langs = _langs(batch, lang_col)
            texts = textscan.strings(batch, text_col)
            parts = []
            for c in textscan.chunks(texts, lower=False):
                parts.append(_base(c))
                _, names, char_d, word_d = _distances(c, langs, known, True)
                limit = np.array([rule["word_limits"].get(x, 1.0) for x in names])
                parts[-1] += [char_d, word_d, limit]
            n_words, chars, symbols, lines, repeats, char_d, word_d, limit = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else [np.zeros(0)] * 8
            failed = (n_words < 20) | (100 * repeats > 30 * n_words)
            some = np.maximum(n_words, 1)
            far = (n_words >= rule["min_words"]) & ((char_d > rule["max_char_distance"] + rule["slack_words"] / some) | (word_d > limit + rule["word_slack_words"] / some))
            added = [n_words, chars, symbols, lines, repeats, char_d, word_d, failed, ~(failed | far)]
            cols = [batch.column(batch.schema.get_field_index(n)) for n in keep] + [pa.array(x) for x in added]
            yield pa.RecordBatch.from_arrays([x.cast(f.type) for x, f in zip(cols, schema, strict=True)], schema=schema)

    return run


def _base(c: textscan.Chunk) -> list[np.ndarray]:
    """n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words of each document of the chunk."""
    c.words(textscan.NON_SPACE)
    body = c.data[: c.size]
    sums = lambda mask: np.diff(np.concatenate(([0], np.cumsum(mask)))[c.offs])
    chars = sums(c.inside & ((body & 0xC0) != 0x80))
    symbols = sums(_SYMBOL[body])
    lines = np.zeros(c.n, np.int64)
    raw = body.tobytes()
    for d in range(c.n):
        own = raw[c.offs[d] : c.offs[d + 1]].split(b"\n")
        if len(own) > 1 and len(set(own)) < len(own):
            own = [x for x in own if x.split()]
            lines[d] = len(own) - len(set(own))
    repeats = np.zeros(c.n, np.int64)
    h = c.hashes()
    w = textscan.windows(h, 8)
    if len(w):
        doc = c.doc_of_word()
        real = np.flatnonzero(c.left()[: len(w)] >= 8)
        key = textscan.mix(w[real] ^ textscan.mix(doc[real].astype(np.uint64) + np.uint64(1)))
        order = np.argsort(key)
        ranked = key[order]
        same = ranked[1:] == ranked[:-1]
        twice = np.zeros(len(key), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        cover = np.zeros(len(h) + 1, np.int32)
        np.add.at(cover, real[twice], 1)
        np.add.at(cover, real[twice] + 8, -1)
        repeats = np.bincount(doc[np.cumsum(cover)[:-1] > 0], minlength=c.n)
    return [np.diff(c.first), chars, symbols, lines, repeats]


def judge_quality(docs: DataFrame, *, text_col: str = "text", lang_col: str = "lang", references: DataFrame | None = None, common_share: float = 0.002, min_words: int = 20, min_reference_words: int = 2000, max_char_distance: float = 0.18, word_deviations: float = 2.5, slack_words: float = 2.0, word_slack_words: float = 4.0, min_reference_share: float = 0.001) -> DataFrame:
    """Adds the base counts, both distances, base_failed and kept to every document.

    The references are the counts over all of ``docs`` unless given; what is collected and broadcast of them is at
    most 1 / ``common_share`` words, 9 * 2001 shares and 2001 distances for each of at most 1 / ``min_reference_share`` + 1
    references, whatever the number of documents.
    """
    from pyspark.sql.pandas.types import to_arrow_schema

    keep = [c for c in docs.columns if c not in ADDED]
    found = language_references(docs, text_col=text_col, lang_col=lang_col, common_share=common_share, min_reference_words=min_reference_words, min_reference_share=min_reference_share) if references is None else references
    refs = docs.sparkSession.sparkContext.broadcast(References([tuple(r) for r in found.collect()]))
    langs = [lang_col] if lang_col in docs.columns else []
    steps = docs.select(text_col, *langs).mapInArrow(_spread(refs, text_col, lang_col, min_words), "lang string, kind string, key long, n long")
    limits = word_limits([tuple(r) for r in steps.groupBy("lang", "key").agg(F.sum("n")).collect()], word_deviations)
    kinds = [T.LongType()] * 5 + [T.DoubleType()] * 2 + [T.BooleanType()] * 2
    schema = T.StructType([*docs.select(*keep).schema.fields, *(T.StructField(n, t) for n, t in zip(ADDED, kinds, strict=True))])
    rule = {"min_words": min_words, "max_char_distance": max_char_distance, "word_limits": limits, "slack_words": slack_words, "word_slack_words": word_slack_words}
    return docs.select(*keep).mapInArrow(_judge(refs, text_col, lang_col, keep, to_arrow_schema(schema), rule), schema)


def op6_quality_rules(spark, sf_dir: str) -> DataFrame:
    """Per document: the base counts and the verdict."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    return judge_quality(docs).select("doc_id", *ADDED)
