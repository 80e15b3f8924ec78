"""Which column sets get a stratified sample, under a storage budget.

Value of a family of sets: for each past column set its frequency times its sparsity times the best coverage that a
chosen set gives it. Statistics come from Spark; the search runs on the driver, over bit masks, and its size depends on
the number of column sets alone.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .strata import group_counts_many


@dataclass(frozen=True)
class Stat:
    """Of one column set: distinct values, groups below the cap, rows of its sample."""

    groups: int
    sparse: int
    rows: int


def stats_many(df: DataFrame, sets: list[tuple[str, ...]], k: int, m: int, batch: int = 8) -> dict[tuple[str, ...], Stat]:
    """Statistics of many sets, one scan for each ``batch`` of them."""
    out: dict[tuple[str, ...], Stat] = {}
    for at in range(0, len(sets), batch):
        some = [list(s) for s in sets[at : at + batch]]
        counts = group_counts_many(df, some).groupBy("set_id").agg(F.count(F.lit(1)).alias("groups"), F.count_if(F.col("cnt") < m).alias("sparse"), F.sum(F.least("cnt", F.lit(k))).alias("rows"))
        for r in counts.collect():
            out[tuple(some[r["set_id"]])] = Stat(r["groups"], r["sparse"], r["rows"])
    return out


def coverage(phi: tuple[str, ...], q: tuple[str, ...], groups: dict[tuple[str, ...], int]) -> float:
    """How much of q's values a sample on phi keeps: all for a superset, a share for a subset, else nothing."""
    a, b = set(phi), set(q)
    if b <= a:
        return 1.0
    if a <= b:
        return min(1.0, (groups[phi] if phi else 1) / max(1, groups[q]))
    return 0.0


@dataclass
class Choice:
    chosen: list[tuple[str, ...]]
    covered: dict[tuple[str, ...], float]
    value: float
    rows: int
    gap: float = 0.0


def choose_sets(frequency: dict[tuple[str, ...], float], stats: dict[tuple[str, ...], Stat], candidates: list[tuple[str, ...]], budget_rows: float, solver: str = "exact", most_nodes: int | None = None, uniform_rows: int = 0) -> Choice:
    """The family of candidates with the largest value within the budget.

    exact: branch and bound from the greedy solution, with the fractional knapsack over gains as bound (gains only
    shrink as a family grows); greedy: by gain per row, or the best single set; enumerate: all families. ``most_nodes`` stops
    the exact search early; ``gap`` then tells how much better the optimum may be. The empty set among the candidates is a
    uniform sample of ``uniform_rows`` rows.
    """
    groups = {s: stats[s].groups for s in stats}
    past = sorted(frequency)
    worth = [frequency[q] * stats[q].sparse for q in past]
    cost = lambda c: stats[c].rows if c else uniform_rows
    items = sorted({c for c in candidates if cost(c) <= budget_rows})
    rows = [cost(c) for c in items]
    cover = [[coverage(c, q, groups) for q in past] for c in items]

    def value(family: list[int]) -> float:
        return sum(w * max((cover[i][j] for i in family), default=0.0) for j, w in enumerate(worth))

    def order(family: list[int]) -> tuple:
        return (-round(value(family), 9), sum(rows[i] for i in family), [items[i] for i in sorted(family)])

    def greedy() -> list[int]:
        best, left, have = [], budget_rows, [0.0] * len(past)
        while True:
            gains = []
            for i in range(len(items)):
                if i not in best and rows[i] <= left:
                    gain = sum(w * max(0.0, cover[i][j] - have[j]) for j, w in enumerate(worth))
                    if gain > 1e-12:
                        gains.append((-gain / max(rows[i], 1), rows[i], items[i], i))
            if not gains:
                break
            i = min(gains)[3]
            best.append(i)
            left -= rows[i]
            have = [max(h, cover[i][j]) for j, h in enumerate(have)]
        single = min(([i] for i in range(len(items))), key=order, default=[])
        return min(best, single, key=order)

    gap = 0.0
    if solver == "greedy":
        family = greedy()
    elif solver == "enumerate":
        family = min(([i for i in range(len(items)) if mask >> i & 1] for mask in range(1 << len(items)) if sum(rows[i] for i in range(len(items)) if mask >> i & 1) <= budget_rows), key=order)
    else:
        family, nodes = greedy(), 0

        def search(free: list[int], taken: list[int], left: float, have: list[float]) -> None:
            nonlocal family, nodes, gap
            nodes += 1
            now = sum(w * h for w, h in zip(worth, have, strict=True))
            if order(taken) < order(family):
                family = list(taken)
            gains = [(sum(w * max(0.0, cover[i][j] - have[j]) for j, w in enumerate(worth)), i) for i in free if rows[i] <= left]
            gains = sorted(((g, i) for g, i in gains if g > 1e-12), key=lambda x: (-x[0] / max(rows[x[1]], 1), items[x[1]]))
            bound, room = now, left
            for g, i in gains:
                part = min(1.0, room / rows[i]) if rows[i] else 1.0
                bound += g * part
                room -= rows[i] * part
                if room <= 0:
                    break
            if not gains or bound < value(family) - 1e-12:
                return
            if most_nodes is not None and nodes > most_nodes:
                gap = max(gap, bound - value(family))
                return
            i = gains[0][1]
            rest = [k for _, k in gains[1:]]
            search(rest, [*taken, i], left - rows[i], [max(h, cover[i][j]) for j, h in enumerate(have)])
            search(rest, taken, left, have)

        search(list(range(len(items))), [], budget_rows, [0.0] * len(past))
    covered = {q: max((cover[i][j] for i in family), default=0.0) for j, q in enumerate(past)}
    return Choice(sorted(items[i] for i in family), covered, value(family), sum(rows[i] for i in family), gap)


def true_coverage(sample: DataFrame, base: DataFrame, q: list[str]) -> DataFrame:
    """One row: share of the base's values of q that occur in the sample."""
    values = base.select(*q).distinct()
    same = [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in q]
    found = values.alias("a").join(sample.select(*q).distinct().withColumn("__in", F.lit(1.0)).alias("b"), same, "left")
    return found.agg(F.avg(F.coalesce("b.__in", F.lit(0.0))).alias("coverage"))


def refresh(old: list[tuple[str, ...]], frequency: dict[tuple[str, ...], float], stats: dict[tuple[str, ...], Stat], candidates: list[tuple[str, ...]], budget_rows: float, margin: float = 0.1) -> dict[str, list[tuple[str, ...]]]:
    """What to keep, build and drop when the workload has shifted: nothing, unless the new choice is better by the margin."""
    groups = {s: stats[s].groups for s in stats}
    now = sum(f * stats[q].sparse * max((coverage(c, q, groups) for c in old), default=0.0) for q, f in frequency.items())
    best = choose_sets(frequency, stats, candidates, budget_rows)
    if best.value <= now * (1 + margin):
        return {"keep": sorted(old), "build": [], "drop": []}
    return {"keep": sorted(set(old) & set(best.chosen)), "build": sorted(set(best.chosen) - set(old)), "drop": sorted(set(old) - set(best.chosen))}
