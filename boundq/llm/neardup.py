"""MinHash near-dedup (operator 8) with bottom-k sketches from one hash function.

1. One scan gives each document the size of its shingle set, a digest of the set and the ``k`` smallest hash values
   of its shingles (the sketch). Equal sets are one class, represented by their smallest id.
2. Inverted lists: classes by retained value. A value that occurs once generates nothing and goes; a class with too
   few values left to be linked with any other goes. Linked classes share at least ``least_overlap`` sketch values, so a
   class is listed only under its rarest values, all but the ``least_overlap`` - 1 most frequent ones: two linked
   classes still meet, and values of passages that very many documents hold generate no pairs.
3. Stars: in each list every class meets only the list's head. A pair stays if the sketch of the union estimates
   enough similarity, and is verified by the exact Jaccard similarity of the full sets. Verified links give
   components. So a group of copies costs a multiple of its size, not its square.
4. Remainder, for links that no star has: lists whose members are not all in one component are joined with themselves,
   members of different components only. In long lists (``long_list`` members) every class has its number of shingles
   that no other class in long lists has. They bound the similarity to any class of a given size; classes look up only bands of
   sizes within their bound. A near-copy that is too far from a group's head for a link is mostly too far from every
   member, and looks up nothing. As heads are the classes with the smallest share of such shingles, most others are
   linked to them. Every class also has the parities of its shingles in ``PARITIES`` buckets: two sets differ in at
   least as many elements as parities, which rules out most pairs inside the join. Both bounds are exact. Estimate and
   exact check follow as before.

The estimate keeps pairs far below the threshold: with k = 64 and similarity 0.8 a union sketch has 51 common values
on average with deviation 3.2, and the limits lie seven deviations lower, so no link is lost in practice, and links are
exact. Sets of at most ``k`` shingles are held whole.

Empty texts, nulls and texts without words have empty sets and are linked with nothing. A document of fewer words
than a shingle has its whole sequence as its only element. Null ids form no links. Rows of equal id and text are in
one class.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import textscan
from .components import connected_components
from .shared import discard, durable

_TOP = np.uint64(1 << 63)
#: Buckets of the parity vector, in words of 64.
PARITIES = 512


def _shingle_sets(c: textscan.Chunk, words: int) -> Iterator[np.ndarray]:
    """Sorted distinct shingle hashes of each document of the chunk."""
    c.words(textscan.NON_SPACE)
    h = c.hashes()
    w = textscan.windows(h, words)
    for d in range(c.n):
        a, b = int(c.first[d]), int(c.first[d + 1])
        yield np.unique(w[a : b - words + 1] if b - a >= words else textscan.windows(h[a:b], b - a) if b > a else h[:0])


def _signed(x: np.ndarray) -> np.ndarray:
    """As signed numbers in the same order."""
    return (x ^ _TOP).view(np.int64)


def _lists(values: list[np.ndarray]) -> pa.Array:
    offs = np.concatenate(([0], np.cumsum([len(v) for v in values]))).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offs), pa.array(np.concatenate(values) if values else np.zeros(0, np.int64)))


def _sketches(id_col: str, text_col: str, words: int, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.column(batch.schema.get_field_index(id_col))
            for c in textscan.chunks(textscan.strings(batch, text_col), lower=True):
                n, d1, d2, low = [], [], [], []
                for s in _shingle_sets(c, words):
                    m = textscan.mix(s)
                    n.append(len(s))
                    d1.append(int(m.sum(dtype=np.uint64)))
                    d2.append(int(np.bitwise_xor.reduce(textscan.mix(m + np.uint64(7)))) if len(s) else 0)
                    low.append(_signed(s[:k]))
                digest = [pa.array(np.array(x, np.uint64).view(np.int64)) for x in (d1, d2)]
                yield pa.RecordBatch.from_arrays([names.slice(c.lo, c.n), pa.array(n, pa.int64()), *digest, _lists(low)], names=["id", "n", "d1", "d2", "sketch"])

    return run


def _full_sets(id_col: str, text_col: str, words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names = batch.column(batch.schema.get_field_index(id_col))
            for c in textscan.chunks(textscan.strings(batch, text_col), lower=True):
                sets = list(_shingle_sets(c, words))
                odd = [np.packbits(np.bincount((s >> np.uint64(20)).astype(np.int64) % PARITIES, minlength=PARITIES).astype(np.uint8) & 1).view(np.int64) for s in sets]
                yield pa.RecordBatch.from_arrays([names.slice(c.lo, c.n), _lists([_signed(s) for s in sets]), _lists(odd)], names=["id", "shingles", "parity"])

    return run


class _Join:
    """The steps of one run, which share their parameters."""

    def __init__(self, docs: DataFrame, id_col: str, text_col: str, words: int, percent: int, k: int, long_list: int):
        self.long_list = long_list
        self.docs, self.id_col, self.text_col, self.words, self.percent, self.k = docs.select(id_col, text_col), id_col, text_col, words, percent, k
        self.id_type = docs.schema[id_col].dataType.simpleString()
        t = percent / 100
        #: Seven deviations below what sketches of linked sets share on average.
        self.least_overlap = max(1, math.floor(k * t - 7 * math.sqrt(k * t * (1 - t))))

    def sketches(self) -> DataFrame:
        ddl = f"id {self.id_type}, n long, d1 long, d2 long, sketch array<long>"
        return durable(self.docs.mapInArrow(_sketches(self.id_col, self.text_col, self.words, self.k), ddl), "sketches")

    def needed(self):
        """Fewest values that the sketches of two linked classes share, for one of n elements."""
        return F.least(F.lit(self.least_overlap), F.ceil(F.col("n") * self.percent / 100))

    def near(self, n_a, n_b, own_a, own_b, parity_a, parity_b):
        """Can these sets be similar enough, by elements that the other lacks and by parities?"""
        total = n_a + n_b
        common = F.least(n_a - own_a, n_b - own_b)
        odd = [F.bit_count(F.get(parity_a, F.lit(i)).bitwiseXOR(F.get(parity_b, F.lit(i)))) for i in range(PARITIES // 64)]
        return (common * (100 + self.percent) >= total * self.percent) & (sum(odd[1:], odd[0]) * (100 + self.percent) <= total * (100 - self.percent))

    def verified(self, pairs: DataFrame, sketches: DataFrame, sets: DataFrame) -> DataFrame:
        """Those of the pairs (a, b) that are links: by the union's sketch, then by the full sets."""
        side = lambda df, x, what: df.select(F.col("id").alias(x), F.col(what).alias(f"s{x}"))
        both = pairs.join(side(sketches, "a", "sketch"), "a").join(side(sketches, "b", "sketch"), "b")
        union = F.slice(F.array_sort(F.array_union("sa", "sb")), 1, self.k)
        same = F.size(F.array_intersect(union, F.array_intersect("sa", "sb")))
        likely = durable(both.where(same >= F.least(F.lit(self.least_overlap), F.ceil(F.size(union) * self.percent / 100))).select("a", "b"), "likely")
        ids = durable(likely.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "likely-ids")
        sets = sets.join(ids, "id", "left_semi")  # only these sets are moved
        pair = likely.join(side(sets, "a", "shingles"), "a").join(side(sets, "b", "shingles"), "b")
        common, total = F.size(F.array_intersect("sa", "sb")).alias("common"), (F.size("sa") + F.size("sb")).alias("total")
        return durable(pair.select("a", "b", common, total).where(F.col("common") * (100 + self.percent) >= F.col("total") * self.percent).select("a", "b"), "links")

    def listed(self, sketches: DataFrame) -> DataFrame:
        """(v, id, n, members): each class under its rarest recurring values."""
        postings = sketches.select("id", "n", F.size("sketch").alias("kept"), F.explode("sketch").alias("v"))
        lists = durable(postings.groupBy("v").agg(F.count(F.lit(1)).alias("members")).where("members > 1"), "lists")  # joins of stored tables are split at long lists
        place = F.row_number().over(Window.partitionBy("id").orderBy("members", "v"))
        recurring = F.count(F.lit(1)).over(Window.partitionBy("id"))
        ranked = postings.join(lists, "v").withColumn("__place", place).withColumn("__recurring", recurring)
        enough = F.col("__recurring") >= self.needed()
        rare = F.col("__place") + F.col("kept") - F.col("__recurring") <= F.col("kept") - self.needed() + 1
        return durable(ranked.where(enough & rare).select("v", "id", "n", "members"), "listed")

    def unshared(self, listed: DataFrame, sets: DataFrame) -> DataFrame:
        """(id, parity, own): for classes in long lists, how many of their shingles no other such class has."""
        ids = listed.where(F.col("members") >= self.long_list).select("id").distinct()
        elements = sets.join(ids, "id", "left_semi").select("id", F.explode("shingles").alias("e"))
        lone = elements.groupBy("e").agg(F.count(F.lit(1)).alias("c"), F.min("id").alias("id")).where("c = 1")
        return sets.select("id", "parity").join(lone.groupBy("id").agg(F.count(F.lit(1)).alias("own")), "id", "left").select("id", "parity", F.coalesce("own", F.lit(0)).alias("own"))

    def band(self, n):
        """Few bands, as a class is repeated for each that it looks up; sizes are compared inside them."""
        return F.floor(F.log(n.cast("double")) * 8)

    def remainder(self, listed: DataFrame, parts: DataFrame) -> DataFrame:
        """Pairs (a, b) of different components that a list holds and that sizes and unshared shingles allow."""
        known = listed.join(parts, "id", "left").withColumn("part", F.coalesce("component", "id"))
        known = durable(known, "known")
        mixed = durable(known.groupBy("v").agg(F.min("part").alias("p"), F.max("part").alias("q")).where("p <> q").select("v"), "mixed")
        known = known.join(mixed, "v")
        n, own = F.col("n"), F.col("own")
        least = F.ceil(n * self.percent / 100)
        most = F.least(n, F.floor((n - own) * (100 + self.percent) / self.percent) - n)  # sizes of partners that are not larger
        large = known.where(most >= least).select("v", F.col("id").alias("a"), n.alias("x"), own.alias("u"), F.col("part").alias("p"), F.col("parity").alias("pa"), F.explode(F.sequence(self.band(least), self.band(most))).alias("band"))
        small = known.select("v", F.col("id").alias("b"), n.alias("y"), own.alias("w"), F.col("part").alias("q"), F.col("parity").alias("pb"), self.band(n).alias("band"))
        pairs = large.join(small, ["v", "band"]).where((F.col("x") > F.col("y")) | ((F.col("x") == F.col("y")) & (F.col("a") < F.col("b"))))
        pairs = pairs.where(F.col("p") != F.col("q")).where(self.near(*(F.col(c) for c in ("x", "y", "u", "w", "pa", "pb"))))
        return pairs.select("a", "b").distinct()

    def representatives(self, drawn: DataFrame, full: DataFrame, classes: DataFrame) -> DataFrame:
        """(id, n, sketch) of each class, one row for an id; only ids that occur in several rows are brought together."""
        rows = drawn.where("n > 0 and id is not null").join(classes.select(F.col("class").alias("id")), "id", "left_semi").select("id", "n", "sketch")
        repeated = durable(full.groupBy("id").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select("id"), "repeated")
        if repeated.isEmpty():
            return rows
        return rows.join(repeated, "id", "left_anti").unionByName(rows.join(repeated, "id", "left_semi").dropDuplicates(["id"]))

    def run(self) -> DataFrame:
        drawn = self.sketches()
        docs = durable(drawn.select("id", "n", "d1", "d2"), "digests")
        full = docs.where("n > 0 and id is not null")
        classes = durable(full.groupBy("d1", "d2", "n").agg(F.min("id").alias("class")), "classes")
        sketches = durable(self.representatives(drawn, full, classes), "class-sketches")
        discard(drawn)  # copies need no sketches from here on
        listed = self.listed(sketches)
        ids = durable(listed.select("id").distinct(), "listed-ids")
        sketches = sketches.join(ids, "id", "left_semi").select("id", "sketch")
        texts = self.docs.join(ids.withColumnRenamed("id", self.id_col), self.id_col, "left_semi")
        sets = durable(texts.mapInArrow(_full_sets(self.id_col, self.text_col, self.words), f"id {self.id_type}, shingles array<long>, parity array<long>"), "sets")
        own = durable(self.unshared(listed, sets), "unshared")
        listed = listed.join(own, "id").withColumn("own", F.when(F.col("members") >= self.long_list, F.col("own")).otherwise(0))
        listed = durable(listed, "listed")
        heads = durable(listed.groupBy("v").agg(F.min(F.struct((F.col("own") / F.col("n")).alias("share"), "id", "n", "own", "parity")).alias("head")), "heads")
        stars = listed.join(heads, "v").where(F.col("id") != F.col("head.id")).where(self.near(*(F.col(c) for c in ("n", "head.n", "own", "head.own", "parity", "head.parity"))))
        links = self.verified(stars.select(F.col("head.id").alias("a"), F.col("id").alias("b")).distinct(), sketches, sets)
        parts = connected_components(links).select("id", "component")
        more = self.verified(durable(self.remainder(listed, parts), "remainder"), sketches, sets)
        found = connected_components(links.unionByName(more))
        member = full.select("id", "d1", "d2", "n").join(classes, ["d1", "d2", "n"]).select("id", "n", "class")
        linked = member.join(found.select(F.col("id").alias("class"), "component"), "class", "left").select("id", "n", F.coalesce("component", "class").alias("component"))
        alone = docs.where("n = 0 or id is null").select("id", "n", F.col("id").alias("component"))
        return linked.unionByName(alone)


def near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", shingle_words: int = 5, percent: int = 80, k: int = 64, long_list: int = 16) -> DataFrame:
    """(id, n_shingles, component_id, kept): documents linked at ``percent`` of Jaccard similarity, directly or over others."""
    out = _Join(docs, id_col, text_col, shingle_words, percent, k, long_list).run()
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.col("component").alias("component_id"), F.coalesce(F.col("id") == F.col("component"), F.lit(True)).alias("kept"))


def drop_near_duplicates(docs: DataFrame, *, id_col: str = "doc_id", **options) -> DataFrame:
    """``docs`` with one document, that of the smallest id, for each group of near-duplicates."""
    gone = near_duplicates(docs, id_col=id_col, **options).where(~F.col("kept")).select(id_col)
    return docs.join(gone, id_col, "left_anti").select(*docs.columns)


def op8_near_duplicates(spark, sf_dir: str) -> DataFrame:
    """Components of documents whose sets of four-word shingles have a similarity of at least 0.8."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), shingle_words=4)
