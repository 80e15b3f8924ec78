"""License scans (operator 10): a positional index of rare tokens, in DataFrame functions only.

Templates are word sequences with a label and a mandatory key phrase. Their words' document frequencies are counted
over all documents; each template is indexed by the ``rare_words`` words of its key phrase with the highest inverse document frequency, and
their positions. A document looks up its words in that index; each hit proposes a template at a relative position,
and where all of a template's indexed words propose the same position, the key phrase is verified there word by word.
The score is the largest share of a proposed template's weight (the sum of inverse document frequencies of its words)
that stands in place in the document. All of it is row-local: one narrow scan for the frequencies (its result has as
many rows as the templates have words), one for the matches, no shuffle of documents and no skew.

Nulls and empty texts have no words, labels or places, and score 0. Repeated rows get equal results. Columns of the
input that clash with the added ones are replaced.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .urlfilter import _LOWER, _UPPER

ADDED = ["n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"]
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

#: Label, phrase, and if it is one of the base phrases. The whole phrase is mandatory unless [..] marks a part.
TEMPLATES = [
    ("mit", "under the mit license", True),
    ("apache-2", "apache license version 2", True),
    ("cc-by-nc", "cc by nc", True),
    ("gpl-3", "gnu general public license version 3", False),
    ("gpl-2", "gnu general public license version 2", False),
    ("agpl-3", "gnu affero general public license version 3", False),
    ("lgpl", "gnu lesser general public license", False),
    ("mpl-2", "mozilla public license version 2", False),
    ("mpl-2", "mozilla public license v 2", False),
    ("bsd", "[redistribution and use in source and binary forms] with or without modification are permitted", False),
    ("mit", "[permission is hereby granted free of charge to any person obtaining a copy] of this software", False),
    ("isc", "[permission to use copy modify and or distribute this software] for any purpose", False),
    ("unlicense", "[free and unencumbered software] released into the public domain", False),
    ("cc-by-sa", "cc by sa", False),
    ("cc0", "cc0 1 0", False),
]


def words_of(text: Column) -> Column:
    """The words of a text, A-Z lower-cased; none for null."""
    return F.regexp_extract_all(F.translate(F.coalesce(text.cast("string"), F.lit("")), _UPPER, _LOWER), F.lit(WORD), F.lit(0))


def parse_templates(templates: list[tuple[str, str, bool]]) -> list[dict]:
    out = []
    for label, phrase, base in templates:
        head, mark, rest = phrase.partition("[")
        key, _, tail = rest.partition("]") if mark else ("", "", "")
        words = f"{head} {key} {tail}".split()
        at = len(head.split()) if mark else 0
        out.append({"label": label, "words": words, "key_at": at, "key": key.split() if mark else words, "base": base})
    return out


def document_frequencies(docs: DataFrame, vocabulary: list[str], *, text_col: str = "text") -> DataFrame:
    """(word, df): in how many documents each word of the vocabulary occurs; word null: the number of documents."""
    known = F.array(*[F.lit(w) for w in vocabulary])
    own = F.array_intersect(words_of(F.col(text_col)), known)
    return docs.select(F.explode(F.concat(own, F.array(F.lit(None).cast("string")))).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("df"))


def _text_array(words: list[str]) -> Column:
    return F.array(*[F.lit(w) for w in words])


def scan_licenses(docs: DataFrame, *, text_col: str = "text", templates: list[tuple[str, str, bool]] = TEMPLATES, rare_words: int = 2) -> DataFrame:
    """Adds n_words, n_base, first_word, last_word, base_labels, labels and score."""
    found = parse_templates(templates)
    vocabulary = sorted({w for t in found for w in t["words"]})
    df = {r["word"]: r["df"] for r in document_frequencies(docs, vocabulary, text_col=text_col).collect()}
    n = df.get(None, 0)
    idf = {w: math.log((n + 1) / (df.get(w, 0) + 1)) + 1e-9 for w in vocabulary}

    postings: dict[str, list[tuple[int, int]]] = {}  # word -> (template, position)
    for k, t in enumerate(found):
        order = sorted(range(t["key_at"], t["key_at"] + len(t["key"])), key=lambda j, t=t: (-idf[t["words"][j]], j))
        t["index"] = order[:rare_words]
        for j in t["index"]:
            postings.setdefault(t["words"][j], []).append((k, j))
    index = F.create_map(*[x for w, hits in sorted(postings.items()) for x in (F.lit(w), F.array(*[F.struct(F.lit(k).alias("t"), F.lit(j).alias("at")) for k, j in hits]))])
    rare = sorted(postings)

    keep = [c for c in docs.columns if c not in ADDED]
    with_words = docs.select(*keep, words_of(F.col(text_col)).alias("__w"))
    spots = F.filter(F.transform("__w", lambda w, i: F.when(w.isin(rare), F.struct(w.alias("w"), i.alias("i")))), lambda x: x.isNotNull())
    proposed = F.flatten(F.transform(spots, lambda x: F.transform(F.element_at(index, x["w"]), lambda p: F.struct(p["t"].alias("t"), (x["i"] - p["at"]).alias("s")))))
    proposals = with_words.withColumn("__all", proposed)

    def at(start: Column, position: int) -> Column:
        return F.get("__w", start + position)

    def share(t: dict, start: Column) -> Column:
        """Share of the template's weight that stands in place."""
        total = sum(idf[w] for w in t["words"])
        parts = [F.when(at(start, j) == w, F.lit(idf[w] / total)).otherwise(F.lit(0.0)) for j, w in enumerate(t["words"])]
        return F.least(F.lit(1.0), F.round(sum(parts[1:], parts[0]), 9))

    def checked(x: Column) -> Column:
        share_of = F.lit(0.0)
        key_of = F.lit(False)
        for k, t in enumerate(found):
            first = x["s"] + t["key_at"]
            agreed = [at(x["s"], j) == t["words"][j] for j in t["index"]]
            key = (first >= 0) & (F.slice("__w", F.greatest(first, F.lit(0)) + 1, F.lit(len(t["key"]))) == _text_array(t["key"]))
            for a in agreed:
                key = key & F.coalesce(a, F.lit(False))
            share_of = F.when(x["t"] == k, share(t, x["s"])).otherwise(share_of)
            key_of = F.when(x["t"] == k, key).otherwise(key_of)
        return F.struct(x["t"].alias("t"), x["s"].alias("s"), share_of.alias("share"), F.coalesce(key_of, F.lit(False)).alias("ok"))

    hits = proposals.withColumn("__hits", F.transform(F.array_distinct("__all"), checked))
    sure = hits.withColumn("__sure", F.filter("__hits", lambda x: x["ok"]))
    base_ids = [k for k, t in enumerate(found) if t["base"]]
    places = F.filter("__sure", lambda x: x["t"].isin(base_ids))
    names = _text_array([t["label"] for t in found])
    labels = lambda hits: F.array_join(F.array_sort(F.array_distinct(F.transform(hits, lambda x: F.get(names, x["t"])))), ",")
    starts = F.transform("__base", lambda x: x["s"])
    return sure.withColumn("__base", places).select(
        *keep,
        F.size("__w").cast("long").alias("n_words"),
        F.size("__base").cast("long").alias("n_base"),
        F.array_min(starts).cast("long").alias("first_word"),
        F.array_max(starts).cast("long").alias("last_word"),
        labels("__base").alias("base_labels"),
        labels("__sure").alias("labels"),
        F.coalesce(F.array_max(F.transform("__hits", lambda x: x["share"])), F.lit(0.0)).alias("score"),
    )


def op10_license_scan(spark, sf_dir: str) -> DataFrame:
    """License phrases and labels of all documents."""
    return scan_licenses(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")).select("doc_id", *ADDED)
