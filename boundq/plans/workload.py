"""Analysis of a query log: (qid, seq, tbl, qcs, preds, joins, agg)."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .spec import Query

LOG_DDL = "qid long, seq long, tbl string, qcs array<string>, preds string, joins array<string>, agg string"


def qcs_of(query: Query) -> tuple[str, ...]:
    return query.column_set()


def qcs_text(log: DataFrame) -> DataFrame:
    """Adds qcs_key, the sorted distinct columns as one text."""
    return log.withColumn("qcs_key", F.array_join(F.array_sort(F.array_distinct("qcs")), ","))


def qcs_frequencies(log: DataFrame) -> DataFrame:
    """(qcs_key, n, p)."""
    counts = qcs_text(log).groupBy("qcs_key").agg(F.count(F.lit(1)).alias("n"))
    return counts.crossJoin(F.broadcast(counts.agg(F.sum("n").alias("__all")))).select("qcs_key", "n", (F.col("n") / F.col("__all")).alias("p"))


def qcs_coverage_cdf(log: DataFrame) -> DataFrame:
    """(place, share_of_sets, share_of_queries) over sets from the most to the least frequent."""
    freq = qcs_frequencies(log)
    order = Window.orderBy(F.desc("n"), "qcs_key")
    ranked = freq.select("n", F.row_number().over(order).alias("place"), F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("seen"))
    return ranked.crossJoin(F.broadcast(freq.agg(F.sum("n").alias("all_n"), F.count(F.lit(1)).alias("sets")))).select("place", (F.col("place") / F.col("sets")).alias("share_of_sets"), (F.col("seen") / F.col("all_n")).alias("share_of_queries"))


def trim_rare_qcs(log: DataFrame, m: int = 10, strict: bool = False) -> DataFrame:
    """Sets seen at least m times (strict: more than m)."""
    return qcs_frequencies(log).where(F.col("n") > m if strict else F.col("n") >= m)


def qcs_stability(log: DataFrame, steps: int = 10) -> DataFrame:
    """(step, share_of_queries, share_of_sets): sets already seen after a share of the log."""
    keyed = qcs_text(log)
    total = keyed.agg(F.count(F.lit(1)).alias("all_n"), F.count_distinct("qcs_key").alias("sets"))
    first = keyed.groupBy("qcs_key").agg(F.min("seq").alias("first"))
    grid = log.sparkSession.range(1, steps + 1).select(F.col("id").alias("step"))
    joined = grid.crossJoin(F.broadcast(total)).join(first, F.col("first") <= F.floor(F.col("all_n") * F.col("step") / steps), "left")
    return joined.groupBy("step").agg((F.max("step") / steps).alias("share_of_queries"), (F.count("qcs_key") / F.max("sets")).alias("share_of_sets"))


def join_dim_cdf(log: DataFrame, sizes: DataFrame) -> DataFrame:
    """(rows, share): share of joins whose dimension has at most so many rows. sizes: (dim, rows)."""
    joins = log.select(F.explode("joins").alias("dim")).groupBy("dim").agg(F.count(F.lit(1)).alias("n"))
    per = joins.join(F.broadcast(sizes), "dim").groupBy("rows").agg(F.sum("n").alias("n"))  # one row for each size of a dimension
    return per.select("rows", (F.sum("n").over(Window.orderBy("rows")) / F.sum("n").over(Window.partitionBy())).alias("share"))


def score_workload_model(log: DataFrame, split: int, model: str) -> DataFrame:
    """One row: share of later queries (seq > split) that a model of the earlier ones foresees.

    query: the same columns, predicates and aggregate; predicate: the same predicates; qcs: the same columns; none: nothing is assumed.
    """
    keyed = qcs_text(log)
    key = {"query": ["qcs_key", "preds", "agg"], "predicate": ["preds"], "qcs": ["qcs_key"], "none": []}[model]
    late = keyed.where(F.col("seq") > split)
    if not key:
        return late.agg(F.lit(1.0).alias("hit_rate"))
    known = keyed.where(F.col("seq") <= split).select(*key).distinct().withColumn("__known", F.lit(1.0))
    return late.join(known, key, "left").agg(F.avg(F.coalesce("__known", F.lit(0.0))).alias("hit_rate"))


def agg_mix(log: DataFrame) -> DataFrame:
    """(agg, share, needs_bootstrap)."""
    counts = log.groupBy("agg").agg(F.count(F.lit(1)).alias("n"))
    total = counts.agg(F.sum("n").alias("__all"))
    return counts.crossJoin(F.broadcast(total)).select("agg", (F.col("n") / F.col("__all")).alias("share"), (~F.col("agg").isin("count", "sum", "avg", "var", "std", "quantile")).alias("needs_bootstrap"))


def candidate_sets(freq: list[tuple[str, int]], max_cols: int = 3, mode: str = "seen", max_groups: int | None = None, groups: dict[tuple[str, ...], int] | None = None) -> list[tuple[str, ...]]:
    """Column sets worth a sample: those of the log, or all their subsets, of at most max_cols columns.

    Sets with more than ``max_groups`` values go; ``groups`` has the number of values of each set (unknown ones stay).
    """
    out: set[tuple[str, ...]] = set()
    for key, _ in freq:
        cols = tuple(sorted(c for c in key.split(",") if c))
        if mode == "seen":
            if 0 < len(cols) <= max_cols:
                out.add(cols)
        else:
            out |= {s for n in range(1, min(max_cols, len(cols)) + 1) for s in combinations(cols, n)}
    if max_groups is not None:
        out = {s for s in out if (groups or {}).get(s, 0) <= max_groups}
    return sorted(out, key=lambda s: (len(s), s))


LOG_COLUMNS = ["l_partkey", "l_suppkey", "l_quantity", "l_discount", "l_shipdate", "l_returnflag", "l_linestatus", "o_custkey", "o_orderpriority", "p_brand"]
LOG_AGGS = ["min", "count", "count", "avg", "sum", "udf", "max", "avg"]


def log_sets(n_sets: int) -> tuple[list[list[str]], list[int]]:
    """The column sets of a generated log, and their shares by a Zipf law as cuts of 0 .. 999,999."""
    weights = [1.0 / (r + 1) for r in range(n_sets)]
    total, cuts, run = sum(weights), [], 0.0
    for w in weights:
        run += w
        cuts.append(int(run / total * 1_000_000))
    sets = [sorted({LOG_COLUMNS[(r * 3 + k * (r // 10 + 1)) % len(LOG_COLUMNS)] for k in range(1 + r % 4)}) for r in range(n_sets)]
    return sets, cuts


def log_of(rows: DataFrame, n_sets: int, seed: int = 1) -> DataFrame:
    """A log with an entry for each row (event_id, seq, user_id): column sets by a Zipf law over users, constants, joins and aggregates by hashes."""
    hashed = lambda salt, m, key: F.pmod(F.conv(F.substring(F.md5(F.concat(F.lit(f"{salt}-{seed}-"), F.col(key).cast("string"))), 1, 8), 16, 10).cast("long"), F.lit(m))
    pick = lambda salt, m: hashed(salt, m, "event_id")
    sets, cuts = log_sets(n_sets)
    rank = F.lit(n_sets - 1)
    for i in range(n_sets - 2, -1, -1):
        rank = F.when(F.col("__u") < cuts[i], F.lit(i)).otherwise(rank)
    all_sets = F.array(*[F.array(*[F.lit(c) for c in s]) for s in sets])
    log = rows.withColumn("qid", F.col("event_id")).withColumn("__u", hashed("set", 1_000_000, "user_id")).withColumn("__r", rank)
    dims = ["orders", "part", "supplier", "nation"]
    return log.select("qid", "seq", F.lit("lineitem").alias("tbl"), F.get(all_sets, F.col("__r")).alias("qcs"), F.concat_ws("=", F.element_at(F.get(all_sets, F.col("__r")), 1), pick("value", 20).cast("string")).alias("preds"), F.slice(F.array(*[F.lit(d) for d in dims]), 1, pick("join", 3).cast("int")).alias("joins"), F.get(F.array(*[F.lit(a) for a in LOG_AGGS]), pick("agg", 8).cast("int")).alias("agg"))
