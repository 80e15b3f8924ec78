"""Toxicity (operator 3): a weighted lexicon matched by an Aho-Corasick automaton.

Texts are folded first: lower case, look-alike letters of other scripts to Latin ones, invisible characters dropped,
digits and signs inside words to the letters they stand for (l, 1 and i become one letter). Accents tell words of some
languages apart, so they stay; strong entries without accents are also looked for in the text without accents. The
lexicon's entries are whole words and beginnings of words. All of it is learnt from labelled rows:

1. entries that enough toxic documents hold; 2. how many of the other documents hold them, hence weights (log odds);
3. exception phrases: an entry with the word before or after it, seen in clean documents and in no toxic one, counts
nothing, and weights are counted again without them; 4. a logistic curve over the weight found and the weight for the length of the text, so that scores are
probabilities.

At most about ``max_labelled`` labelled rows, chosen by a hash of their id, take part in learning; their ids are all
that is broadcast besides the model. Counts are combined in each task and then summed. The scoring scan is narrow.

Null and empty texts score as texts without a hit. A row without an id is scored and not learnt from. A document with
several labels is toxic if one of them says so; null labels are left out. Without toxic or without other labelled
rows no entry is learnt and every score is the share of toxic rows (0 if there are none).
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textscan
from .shared import durable

#: Look-alikes of Latin letters in other scripts.
LOOK_ALIKES = {"а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ѕ": "s", "ј": "j", "к": "k", "м": "m", "н": "h", "т": "t", "в": "b", "ԁ": "d", "ɡ": "g", "α": "a", "β": "b", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "ı": "i", "ß": "ss", "ø": "o", "ł": "i", "æ": "ae", "œ": "oe"}
#: Digits and signs that stand for letters inside a word.
STAND_INS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "i"}


def _bare(char: str) -> str:
    return "".join(x for x in unicodedata.normalize("NFKD", char) if unicodedata.category(x) != "Mn")


class _Folding(dict):
    """Code point -> folded text, filled as code points turn up."""

    def __missing__(self, point: int) -> str:
        char = chr(point)
        if unicodedata.category(char) in ("Cf", "Mn"):
            out = ""
        else:
            whole = unicodedata.normalize("NFKC", char.lower())
            accented = len(whole) == 1 and whole.isalpha() and _bare(whole).isascii() and not whole.isascii()
            out = whole if accented else "".join(LOOK_ALIKES.get(x, x) for x in _bare(whole)).replace("l", "i")
        self[point] = out
        return out


class _Bare(dict):
    """Code point -> the letter without accents."""

    def __missing__(self, point: int) -> str:
        out = self[point] = _bare(chr(point))
        return out


_FOLD, _ACCENTS = _Folding(), _Bare()
#: Weight from which an entry is also looked for in texts without accents.
STRONG = 5.0
_MIXED = re.compile(r"(?<![a-z0-9@$!|])(?=[0-9@$!|]*[a-z])[a-z]*(?:[0-9@$|]|!(?=[a-z0-9]))[a-z0-9@$|!]*")
_GAPS = re.compile(r"[\W_]+")
_IN = str.maketrans(STAND_INS)


def fold(text: str) -> str:
    """Words of the folded text with single spaces between and around them."""
    text = text.translate(_FOLD)
    text = _MIXED.sub(lambda m: m[0].rstrip("!|").translate(_IN) + " ", text)
    return f" {_GAPS.sub(' ', text).strip()} "


def entries_of(word: str) -> list[str]:
    """Lexicon entries that a word holds: itself, and its beginnings of four to seven letters."""
    return [f" {word} ", *(f" {word[:n]}" for n in range(4, min(len(word), 7) + 1))]


def phrases_at(folded: str, at: int) -> list[str]:
    """The word after the space at ``at`` with the word before it, and with the word after it."""
    stop = folded.index(" ", at + 1)
    after = folded.find(" ", stop + 1)
    out = [folded[folded.rfind(" ", 0, at) + 1 : stop]] if at else []
    return out + ([folded[at + 1 : after]] if after > 0 else [])


@dataclass
class Lexicon:
    weights: dict[str, float] = field(default_factory=dict)
    exceptions: frozenset[str] = frozenset()
    curve: tuple[float, float, float] = (0.0, 0.0, 0.0)

    def automaton(self) -> ahocorasick.Automaton:
        out = ahocorasick.Automaton(ahocorasick.STORE_ANY)
        for entry, weight in self.weights.items():
            out.add_word(entry, (entry, weight))
        out.make_automaton()
        return out

    def matches(self, automaton: ahocorasick.Automaton, folded: str) -> Iterator[tuple[int, str, float]]:
        """(place, entry, weight) of every entry found outside exception phrases."""
        if not len(automaton):
            return
        for end, (entry, weight) in automaton.iter(folded):
            at = end - len(entry) + 1
            if not self.exceptions or not any(p in self.exceptions for p in phrases_at(folded, at)):
                yield at, entry, weight

    def features(self, automaton, folded: str) -> tuple[float, float]:
        best: dict[int, float] = {}  # of entries that begin at one place the heaviest counts
        for at, _, weight in self.matches(automaton, folded):
            best[at] = max(best.get(at, 0.0), weight)
        if not folded.isascii() and len(bare := folded.translate(_ACCENTS)) == len(folded):
            for at, entry, weight in self.matches(automaton, bare):
                if weight >= STRONG and entry.isascii():
                    best[at] = max(best.get(at, 0.0), weight)
        raw = sum(best.values())
        return math.log1p(raw), math.log1p(100 * raw / (folded.count(" ") + 20))

    def score(self, x: tuple[float, float]) -> float:
        z = self.curve[0] + self.curve[1] * x[0] + self.curve[2] * x[1]
        return 1 / (1 + math.exp(-max(-50.0, min(50.0, z))))


def _texts(batch: pa.RecordBatch, name: str) -> Iterator[str]:
    for x in textscan.strings(batch, name):
        yield x.as_py() or ""


def _count(wanted, toxic_only: bool):
    """(entry, toxic, other): documents that hold each entry; with ``wanted`` only those."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = wanted.value if wanted else None
        counts = (Counter(), Counter())
        for batch in batches:
            toxic = batch.column(batch.schema.get_field_index("toxic")).to_pylist()
            for text, label in zip(_texts(batch, "text"), toxic, strict=True):
                if toxic_only and not label:
                    continue
                held = {e for w in set(fold(text).split()) for e in entries_of(w)}
                counts[0 if label else 1].update(held & known if known is not None else held)
        names = list(set(counts[0]) | set(counts[1]))
        for i in range(0, len(names), 50_000):
            part = names[i : i + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), *(pa.array([c[n] for n in part], pa.int64()) for c in counts)], names=["entry", "toxic", "other"])

    return run


def _contexts(model):
    """(phrase, toxic, other): phrases around hits and the documents that hold them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon: Lexicon = model.value
        automaton, counts = lexicon.automaton(), (Counter(), Counter())
        for batch in batches:
            toxic = batch.column(batch.schema.get_field_index("toxic")).to_pylist()
            for text, label in zip(_texts(batch, "text"), toxic, strict=True):
                folded = fold(text)
                places = {at for at, _, _ in lexicon.matches(automaton, folded)}
                counts[0 if label else 1].update({p for at in places for p in phrases_at(folded, at)})
        names = list(set(counts[0]) | set(counts[1]))  # other tasks may hold a phrase in documents of the other kind
        for i in range(0, len(names), 50_000):
            part = names[i : i + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), *(pa.array([c[n] for n in part], pa.int64()) for c in counts)], names=["phrase", "toxic", "other"])

    return run


def _recount(model):
    """(entry, toxic, other): documents that hold each entry outside exception phrases."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon: Lexicon = model.value
        automaton, counts = lexicon.automaton(), (Counter(), Counter())
        for batch in batches:
            toxic = batch.column(batch.schema.get_field_index("toxic")).to_pylist()
            for text, label in zip(_texts(batch, "text"), toxic, strict=True):
                counts[0 if label else 1].update({entry for _, entry, _ in lexicon.matches(automaton, fold(text))})
        names = list(set(counts[0]) | set(counts[1]))
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), *(pa.array([c[n] for n in names], pa.int64()) for c in counts)], names=["entry", "toxic", "other"])

    return run


def _cells(model):
    """(x, y, toxic, n): documents by rounded features."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon: Lexicon = model.value
        automaton, cells = lexicon.automaton(), Counter()
        for batch in batches:
            toxic = batch.column(batch.schema.get_field_index("toxic")).to_pylist()
            for text, label in zip(_texts(batch, "text"), toxic, strict=True):
                x, y = lexicon.features(automaton, fold(text))
                cells[(round(x, 1), round(y, 1), int(bool(label)))] += 1
        rows = [(*k, n) for k, n in cells.items()]
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.float64(), pa.float64(), pa.int64(), pa.int64()), strict=True)], names=["x", "y", "toxic", "n"])

    return run


def _curve(rows: list[tuple[float, float, int, int]]) -> tuple[float, float, float]:
    """Logistic regression with a small ridge, by Newton steps; slopes are not negative."""
    x = np.array([[1.0, r[0], r[1]] for r in rows])
    t, n = np.array([float(r[2]) for r in rows]), np.array([float(r[3]) for r in rows])
    b, free = np.zeros(3), np.array([True, True, True])
    for _ in range(3):
        b[:] = 0
        for _ in range(40):
            p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
            g = x.T @ (n * (t - p)) - 0.1 * b * [0, 1, 1]
            h = (x * (n * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ x + 0.1 * np.diag([1e-6, 1, 1])
            step = np.zeros(3)
            step[free] = np.linalg.solve(h[np.ix_(free, free)], g[free])
            size = np.abs(step).max()
            b += step * min(1.0, 2.0 / max(size, 1e-9))
            if size < 1e-6:
                break
        if (b[1:] >= 0).all():
            break
        free[1:] &= b[1:] >= 0
    return tuple(np.where(free, b, 0.0).tolist())


def labelled_rows(docs: DataFrame, labels: DataFrame, *, id_col: str, text_col: str, label_col: str, max_labelled: int) -> DataFrame:
    """(text, toxic) of about ``max_labelled`` labelled documents at most."""
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(id_col).agg((F.max(label_col) > 0).alias("toxic"))
    n = known.count()
    chosen = known.where(F.pmod(F.xxhash64(id_col), F.lit(max(n, 1))) < max_labelled)
    return docs.join(F.broadcast(chosen), id_col).select(F.col(text_col).alias("text"), "toxic")


def learn(rows: DataFrame, *, min_share: float = 0.002, min_toxic: int = 3, min_weight: float = 2.5, min_exception: int = 3) -> Lexicon:
    """A lexicon from (text, toxic) rows."""
    context = rows.sparkSession.sparkContext
    size = {bool(r[0]): r[1] for r in rows.groupBy("toxic").count().collect()}
    n_toxic, n_other = size.get(True, 0), size.get(False, 0)
    if not n_toxic or not n_other:
        share = n_toxic / max(1, n_toxic + n_other)
        return Lexicon(curve=(math.log(max(share, 1e-9) / max(1 - share, 1e-9)), 0.0, 0.0))
    ddl = "entry string, toxic long, other long"
    summed = lambda df, key: df.groupBy(key).agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other"))
    least = max(min_toxic, math.ceil(min_share * n_toxic))
    common = summed(rows.mapInArrow(_count(None, True), ddl), "entry").where(F.col("toxic") >= least).select("entry").collect()
    wanted = context.broadcast(frozenset(r[0] for r in common))
    counts = summed(rows.mapInArrow(_count(wanted, False), ddl), "entry").collect()
    odds = lambda t, o: math.log((t + 0.5) / (n_toxic + 1)) - math.log((o + 0.5) / (n_other + 1))

    def weighed(rows: list[tuple[str, int, int]], floor: float) -> dict[str, float]:
        weights: dict[str, float] = {}
        for entry, t, o in sorted(rows, key=lambda r: (len(r[0].strip()), r[0])):
            weight = odds(t, o)
            shorter = max((weights.get(entry[:n], 0.0) for n in range(5, len(entry))), default=0.0)
            if t >= least and weight >= floor and weight > shorter + 0.5:
                weights[entry] = round(weight, 6)
        return weights

    bare = context.broadcast(Lexicon(weighed([tuple(r) for r in counts], min_weight / 2)))
    phrases = summed(rows.mapInArrow(_contexts(bare), "phrase string, toxic long, other long"), "phrase")
    exceptions = frozenset(r[0] for r in phrases.where((F.col("toxic") == 0) & (F.col("other") >= min_exception)).select("phrase").collect())
    open_lexicon = context.broadcast(Lexicon(bare.value.weights, exceptions))
    again = summed(rows.mapInArrow(_recount(open_lexicon), ddl), "entry").collect()
    weights = weighed([tuple(r) for r in again], min_weight)
    used = {p.split(" ")[0] for p in exceptions} | {p.split(" ")[-1] for p in exceptions}
    held = {w for w in used if any(e in weights for e in entries_of(w))}
    lexicon = Lexicon(weights, frozenset(p for p in exceptions if held & set(p.split(" "))))
    cells = rows.mapInArrow(_cells(context.broadcast(lexicon)), "x double, y double, toxic long, n long").groupBy("x", "y", "toxic").agg(F.sum("n").alias("n"))
    lexicon.curve = _curve(sorted(tuple(r) for r in cells.collect()))
    return lexicon


def score_toxicity(docs: DataFrame, lexicon: Lexicon, *, text_col: str = "text") -> DataFrame:
    """Adds score (0 to 1) to every row."""
    from pyspark.sql import types as T
    from pyspark.sql.pandas.types import to_arrow_schema

    keep = [c for c in docs.columns if c != "score"]
    schema = T.StructType([*docs.select(*keep).schema.fields, T.StructField("score", T.DoubleType())])
    arrow = to_arrow_schema(schema)
    model = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own: Lexicon = model.value
        automaton = own.automaton()
        for batch in batches:
            scores = [own.score(own.features(automaton, fold(text))) for text in _texts(batch, text_col)]
            cols = [batch.column(batch.schema.get_field_index(n)) for n in keep] + [pa.array(scores, pa.float64())]
            yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(cols, arrow, strict=True)], schema=arrow)

    return docs.select(*keep).mapInArrow(run, schema)


def op3_toxicity(spark, sf_dir: str, max_labelled: int = 200_000) -> DataFrame:
    """Toxicity scores of all documents, learnt from labels outside the held-out third."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    rows = durable(labelled_rows(docs, labels.where(~held_out), id_col="doc_id", text_col="text", label_col="toxic", max_labelled=max_labelled), "labelled")
    scored = score_toxicity(docs, learn(rows))
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
