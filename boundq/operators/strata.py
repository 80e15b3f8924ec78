"""Uniform and stratified samples, their storage, nesting, layout and maintenance.

A sample is its base table plus hidden columns: ``__rate`` (share of its stratum that was kept), ``__n_stratum``
(stratum size in the base), ``__k_stratum`` (rows kept), ``__rank`` (place in the stratum's random order) and
``__rid`` (row identity). Random order is that of a keyed hash, so the best K of a union are among the best K of its
parts: samples are mergeable, and tasks can cut each stratum to K rows before any shuffle.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import TWO32, uniform32
from ..sources.shared import stored

HIDDEN = ["__rate", "__n_stratum", "__k_stratum", "__rank", "__rid"]


def group_counts(df: DataFrame, phi: list[str]) -> DataFrame:
    """(phi..., cnt): stratum sizes; nulls are a stratum."""
    return df.groupBy(*phi).agg(F.count(F.lit(1)).alias("cnt"))


def group_counts_many(df: DataFrame, sets: list[list[str]]) -> DataFrame:
    """(set_id, key, cnt) of several column sets in one scan, by grouping sets."""
    every = sorted({c for s in sets for c in s})
    grouped = df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in every]).agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().alias("__gid"))
    mask = {frozenset(s): i for i, s in enumerate(sets)}
    set_id, key = F.lit(None).cast("int"), F.lit(None).cast("string")
    for s in sets:
        gid = sum(0 if c in s else 1 << (len(every) - 1 - i) for i, c in enumerate(every))
        set_id = F.when(F.col("__gid") == gid, F.lit(mask[frozenset(s)])).otherwise(set_id)
        key = F.when(F.col("__gid") == gid, F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("∅")) for c in s])).otherwise(key)
    return grouped.select(set_id.alias("set_id"), key.alias("key"), "cnt")


def sparsity(counts: DataFrame, m: int, measure: str = "below_cap") -> DataFrame:
    """One row: groups, and how sparse they are: groups below m (strict), singletons, or the share of rows in groups below m."""
    value = {
        "below_cap": F.count_if(F.col("cnt") < m),
        "singletons": F.count_if(F.col("cnt") == 1),
        "tail_mass": F.sum(F.when(F.col("cnt") < m, F.col("cnt")).otherwise(0)) / F.sum("cnt"),
    }[measure]
    return counts.agg(F.count(F.lit(1)).alias("n_groups"), value.alias("sparse"))


def storage_rows(counts: DataFrame, k: int) -> DataFrame:
    """One row: rows of a sample capped at k, and their share of the base."""
    kept = F.sum(F.least("cnt", F.lit(k)))
    return counts.agg(kept.alias("rows"), (kept / F.sum("cnt")).alias("share"))


def zipf_storage(max_frequency: float, s: float, k: int, ranks: int | None = None) -> float:
    """Share of a table that a cap of k keeps when group sizes are max_frequency / rank**s."""
    ranks = ranks or int(max_frequency ** (1 / s))
    sizes = [max_frequency / r**s for r in range(1, ranks + 1)]
    return sum(min(x, k) for x in sizes) / sum(sizes)


def cap_for_rows(counts: DataFrame, n: int) -> DataFrame:
    """One row (cap, rows): the largest cap whose sample has at most n rows.

    Works on distinct sizes and how often each occurs, so that the ordered window is short however many groups there are.
    """
    sizes = counts.groupBy("cnt").agg(F.count(F.lit(1)).alias("groups"))
    up = Window.orderBy("cnt").rowsBetween(Window.unboundedPreceding, -1)
    after = Window.orderBy("cnt").rowsBetween(Window.currentRow, Window.unboundedFollowing)
    steps = sizes.select("cnt", F.coalesce(F.sum(F.col("cnt") * F.col("groups")).over(up), F.lit(0)).alias("small"), F.sum("groups").over(after).alias("large"), F.lag("cnt").over(Window.orderBy("cnt")).alias("below"))
    cap = F.least("cnt", F.floor((F.lit(n) - F.col("small")) / F.col("large")))
    best = steps.withColumn("cap", cap).where((F.col("cap") >= F.coalesce("below", F.lit(0))) & (F.lit(n) >= F.col("small"))).agg(F.coalesce(F.max("cap"), F.lit(0)).cast("long").alias("cap"))
    return counts.crossJoin(F.broadcast(best)).groupBy("cap").agg(F.sum(F.least("cnt", "cap")).alias("rows"))


def cap_by_shares(counts: DataFrame, n: int) -> int:
    """The cap as the share of each group in the largest sample size whose shares, cut to the group sizes, fit into n rows.

    Halves the range of caps; each step is one aggregate over how often each size occurs.
    """
    sizes = stored(counts.groupBy("cnt").agg(F.count(F.lit(1)).alias("groups")), "sizes")
    low, high = 0, sizes.agg(F.coalesce(F.max("cnt"), F.lit(0)).alias("m")).first()["m"]
    while low < high:
        cap = (low + high + 1) // 2
        rows = sizes.agg(F.sum(F.least("cnt", F.lit(cap)) * F.col("groups")).alias("rows")).first()["rows"]
        low, high = (cap, high) if rows <= n else (low, cap - 1)
    return low


def uniform_sample(df: DataFrame, rid: Column, *, fraction: float | None = None, rows: int | None = None, salt: str = "uniform", mode: str = "xxhash64", base_rows: int | None = None) -> DataFrame:
    """A uniform sample by fraction (each row for itself) or of exactly ``rows`` rows; without replacement."""
    marked = df.withColumn("__rid", rid).withColumn("__u", uniform32(F.col("__rid"), salt, mode))
    if rows is None:
        kept = marked.where(F.col("__u") < int(fraction * TWO32))
        rate, n, k = F.lit(float(fraction)), F.lit(base_rows).cast("long"), F.lit(None).cast("long")
        return kept.withColumns({"__rate": rate, "__n_stratum": n, "__k_stratum": k}).drop("__u")
    base = df.count() if base_rows is None else base_rows
    some = marked.where(F.col("__u") < min(TWO32, int(TWO32 * (rows + 6 * math.sqrt(rows) + 10) / max(base, 1)))) if base > 4 * rows else marked
    size = min(rows, base)
    kept = global_rank(some).where(F.col("__rank") <= rows)
    return kept.withColumns({"__rate": F.lit(size / max(base, 1)), "__n_stratum": F.lit(base).cast("long"), "__k_stratum": F.lit(size).cast("long")}).drop("__u")


def global_rank(df: DataFrame, parts: int = 256) -> DataFrame:
    """Adds __rank: 1, 2, ... by (__u, __rid) over all rows, without bringing them together.

    Hashes are uniform, so equal ranges of them are parts of about equal size: ranks inside a part plus the number of
    rows in the parts before it. Only ``parts`` counts meet in one task and are broadcast.
    """
    dealt = df.withColumn("__part", F.floor(F.col("__u") * parts / TWO32).cast("int"))
    counts = dealt.groupBy("__part").agg(F.count(F.lit(1)).alias("__c"))
    before = counts.select("__part", (F.sum("__c").over(Window.orderBy("__part")) - F.col("__c")).alias("__before"))
    place = F.row_number().over(Window.partitionBy("__part").orderBy("__u", "__rid"))
    return dealt.join(F.broadcast(before), "__part").withColumn("__rank", (F.col("__before") + place).cast("long")).drop("__part", "__before")


def numbered(df: DataFrame, *order: str, name: str = "__pos") -> DataFrame:
    """Adds 0, 1, ... in the order of the columns, over all rows, without bringing them together.

    Rows are dealt to ranges of the order and stored; a row's number is that within its range plus the rows of the ranges before.
    """
    dealt = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__range", F.spark_partition_id()).withColumn("__at", F.monotonically_increasing_id())
    dealt = stored(dealt, "ranges")
    counts = dealt.groupBy("__range").agg(F.count(F.lit(1)).alias("__c"), F.min("__at").alias("__from"))
    before = counts.select("__range", "__from", (F.sum("__c").over(Window.orderBy("__range")) - F.col("__c")).alias("__before"))
    return dealt.join(F.broadcast(before), "__range").withColumn(name, F.col("__before") + F.col("__at") - F.col("__from")).drop("__range", "__at", "__from", "__before")


def with_replacement(df: DataFrame, rid: Column, n: int, base_rows: int, salt: str = "draw", mode: str = "xxhash64") -> DataFrame:
    """n independent draws from the rows in identity order: (draw, row...)."""
    placed = numbered(df.withColumn("__rid", rid), "__rid")
    draws = df.sparkSession.range(n).select(F.col("id").alias("draw"), (uniform32(F.col("id").cast("string"), salt, mode) % base_rows).alias("__pos"))
    return draws.join(placed, "__pos")


def stratified_sample(df: DataFrame, phi: list[str], k: int, rid: Column, *, salt: str = "strata", mode: str = "xxhash64", counts: DataFrame | None = None, prune: bool = False) -> DataFrame:
    """min(k, stratum size) rows of every stratum, without replacement.

    prune=True first drops, by the stratum sizes, rows whose hash is too large to be among the best k (their number
    has a margin of six deviations); strata that come out short are completed from all their rows.
    """
    counts = (group_counts(df, phi) if counts is None else counts).withColumnRenamed("cnt", "__n_stratum")
    marked = df.withColumn("__rid", rid).withColumn("__u", uniform32(F.col("__rid"), salt, mode))
    order = Window.partitionBy(*phi).orderBy("__u", "__rid")
    size = F.least(F.col("__n_stratum"), F.lit(k))

    def sized(rows: DataFrame) -> DataFrame:
        same = [F.col(f"s.{c}").eqNullSafe(F.col(f"c.{c}")) for c in phi]
        return rows.alias("s").join(counts.alias("c"), same).select("s.*", "c.__n_stratum")

    def best(rows: DataFrame) -> DataFrame:
        return rows.withColumn("__rank", F.row_number().over(order)).where(F.col("__rank") <= k)

    if prune:
        margin = k * (1 + 6 / math.sqrt(max(k, 1))) + 6
        joined = sized(marked)
        kept = best(joined.where(F.col("__u") < F.least(F.lit(float(TWO32)), TWO32 * margin / F.col("__n_stratum"))))
        short = kept.groupBy(*phi).agg(F.max("__rank").alias("__got"), F.max("__n_stratum").alias("__n")).where(F.col("__got") < F.least("__n", F.lit(k)))
        same = [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in phi]
        full = kept.alias("a").join(short.alias("b"), same, "left_anti")
        redone = best(joined.alias("a").join(short.alias("b"), same, "left_semi"))
        kept = full.unionByName(redone)
    else:
        kept = sized(best(marked))  # sizes are joined to the few rows that are left
    return kept.withColumns({"__k_stratum": size, "__rate": size / F.col("__n_stratum")}).drop("__u")


def expected_rows(t: int, n_base: int, n: int) -> float:
    """Rows of a stratum of t that a uniform sample of n of n_base rows holds on average."""
    return n * t / n_base


def miss_probability(t: int, n_base: int, n: int) -> float:
    """Chance that a uniform sample without replacement holds none of a stratum's t rows."""
    if n + t > n_base:
        return 0.0
    choose = lambda a, b: math.lgamma(a + 1) - math.lgamma(b + 1) - math.lgamma(a - b + 1)
    return math.exp(choose(n_base - t, n) - choose(n_base, n))


def prefix(sample: DataFrame, k: int) -> DataFrame:
    """The sample of the smaller cap k that is nested in a stratified sample."""
    size = F.least(F.col("__n_stratum"), F.lit(k))
    return sample.where(F.col("__rank") <= k).withColumns({"__k_stratum": size, "__rate": size / F.col("__n_stratum")})


def rows_plan(counts: DataFrame, predicate: Column, n: int) -> DataFrame:
    """(phi..., cnt, take): rows to read from each selected stratum so that n rows are read in all."""
    selected = counts.where(predicate)
    cap = cap_for_rows(selected, n).select("cap")
    return selected.crossJoin(F.broadcast(cap)).withColumn("take", F.least("cnt", "cap")).drop("cap")


def ladder(n_max: int, smallest: int = 100, ratio: int = 2) -> list[int]:
    """Nested sizes, largest first halved down to the smallest: twice the rows for a 1/sqrt(2) of the error."""
    sizes = []
    while n_max >= smallest:
        sizes.append(n_max)
        n_max //= ratio
    return sizes[::-1]


def with_level(sample: DataFrame, caps: list[int]) -> DataFrame:
    """Adds __level: the place of the smallest cap in ``caps`` that holds the row."""
    level = F.lit(len(caps))
    for i in range(len(caps) - 1, -1, -1):
        level = F.when(F.col("__rank") <= caps[i], F.lit(i)).otherwise(level)
    return sample.withColumn("__level", level)


def write_layout(sample: DataFrame, phi: list[str], path: str, caps: list[int], partitions: int) -> None:
    """Parquet, one folder per level, ranges of phi in files, random order inside a stratum."""
    ordered = with_level(sample, caps).repartitionByRange(partitions, *phi).sortWithinPartitions("__level", *phi, "__rank")
    ordered.write.mode("overwrite").partitionBy("__level").parquet(path)


def blocks_needed(stored: DataFrame, predicate: Column, level: int) -> DataFrame:
    """(file, rows): files that hold rows of the predicate up to a level."""
    some = stored.where(predicate & (F.col("__level") <= level))
    return some.groupBy(F.col("_metadata.file_path").alias("file")).agg(F.count(F.lit(1)).alias("rows"))


def chunked(df: DataFrame, m: int, rid: Column, salt: str = "chunk", mode: str = "xxhash64") -> DataFrame:
    """Adds __chunk: m disjoint random parts; any of them together are a random sample."""
    return df.withColumn("__chunk", F.floor(uniform32(rid, salt, mode) * m / TWO32).cast("int"))


def merge_samples(a: DataFrame, b: DataFrame, phi: list[str], k: int, salt: str = "strata", mode: str = "xxhash64") -> DataFrame:
    """The stratified sample of a union of disjoint tables, from the samples of the two alone."""
    sizes = a.select(*phi, "__n_stratum").distinct().unionByName(b.select(*phi, "__n_stratum").distinct()).groupBy(*phi).agg(F.sum("__n_stratum").alias("cnt"))
    rows = a.unionByName(b).drop("__rate", "__n_stratum", "__k_stratum", "__rank").withColumnRenamed("__rid", "__key")
    return stratified_sample(rows, phi, k, F.col("__key"), salt=salt, mode=mode, counts=sizes).drop("__key")


def universe_sample(df: DataFrame, key: Column, fraction: float, salt: str = "universe", mode: str = "xxhash64") -> DataFrame:
    """Rows whose join key hashes below the fraction: samples of two tables on one key join like the tables do.

    Two samples drawn row by row would lose most joined pairs; with one key hash a pair is kept whole or not at all, so
    sums over the join are scaled by 1 / fraction once.
    """
    kept = uniform32(key.cast("string"), salt, mode) < int(fraction * TWO32)
    return df.where(kept).withColumn("__rate", F.lit(float(fraction)))


def block_sample(df: DataFrame, block: Column, fraction: float, salt: str = "block", mode: str = "xxhash64") -> DataFrame:
    """Whole blocks at random: cheap to read, but rows of a block are alike, so errors are larger than bars for single rows tell."""
    return universe_sample(df, block, fraction, salt, mode)
