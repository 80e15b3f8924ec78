"""Which samples exist: stored once as Parquet in the shared folder, listed in one small table that the planner reads."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import strata
from . import tables
from .shared import stored

CATALOG_DDL = "sample_id string, tbl string, path string, phi array<string>, cap long, n_rows long, n_base long, cached boolean, caps array<long>, level_rows array<long>"


@dataclass
class StoredSample:
    """A sample with its place in the catalogue; ``caps`` are its nested sizes."""

    sample_id: str
    table: str
    phi: tuple[str, ...]
    cap: int
    rows: DataFrame
    n_rows: int
    n_base: int
    caps: list[int] = field(default_factory=list)
    cached: bool = False
    path: str = ""
    level_rows: dict[int, int] = field(default_factory=dict)  # rows of each nested size

    def level(self, k: int) -> DataFrame:
        """The nested sample of cap (stratified) or row count (uniform) k."""
        if self.phi:
            return strata.prefix(self.rows, k)
        size = min(k, self.n_rows)
        return self.rows.where(F.col("__rank") <= size).withColumns({"__rate": F.lit(size / self.n_base), "__k_stratum": F.lit(size).cast("long")})


class Catalog:
    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.samples: dict[str, StoredSample] = {}

    def add_uniform(self, sf_dir: str, table: str, rows: int, mode: str = "xxhash64", smallest: int = 100) -> StoredSample:
        base = tables.with_strata(tables.table(self.spark, sf_dir, table), table)
        n = base.count()
        sample = stored(strata.uniform_sample(base, tables.row_id(table), rows=rows, base_rows=n, mode=mode), "uniform")
        caps = strata.ladder(min(rows, n), min(smallest, rows, n))
        return self._put(StoredSample(f"{table}-uniform-{rows}", table, (), rows, sample, min(rows, n), n, caps, level_rows={c: c for c in caps}))

    def add_stratified(self, sf_dir: str, table: str, phi: list[str], k: int, mode: str = "xxhash64") -> StoredSample:
        base = tables.with_strata(tables.table(self.spark, sf_dir, table), table)
        counts = stored(strata.group_counts(base, phi), "counts")
        sample = stored(strata.stratified_sample(base, phi, k, tables.row_id(table), mode=mode, counts=counts), "stratified")
        caps = strata.ladder(k, max(1, k // 8))
        size = counts.agg(F.sum("cnt").alias("n"), *[F.sum(F.least("cnt", F.lit(c))).alias(f"rows_{c}") for c in caps]).first()
        return self._put(StoredSample(f"{table}-{'-'.join(phi)}-{k}", table, tuple(sorted(phi)), k, sample, size[f"rows_{k}"], size["n"], caps, level_rows={c: size[f"rows_{c}"] for c in caps}))

    def _put(self, s: StoredSample) -> StoredSample:
        self.samples[s.sample_id] = s
        return s

    def cache(self, share: float = 0.35) -> list[str]:
        """Persists the smallest samples, up to a share of all sample rows; ``uncache`` lets go of them."""
        left = share * sum(s.n_rows for s in self.samples.values())
        done = []
        for s in sorted(self.samples.values(), key=lambda s: (s.n_rows, s.sample_id)):
            if s.n_rows <= left + 1e-9:
                s.rows, s.cached = s.rows.persist(), True
                left -= s.n_rows
                done.append(s.sample_id)
        return done

    def uncache(self) -> None:
        for s in self.samples.values():
            if s.cached:
                s.rows.unpersist()
                s.cached = False

    def as_table(self) -> DataFrame:
        return self.spark.createDataFrame([(s.sample_id, s.table, s.path, list(s.phi), s.cap, s.n_rows, s.n_base, s.cached, s.caps, [s.level_rows[c] for c in s.caps]) for s in self.samples.values()], CATALOG_DDL)

    def save(self, path: str) -> None:
        """Writes every sample and the list of them below ``path``."""
        for s in self.samples.values():
            s.path = f"{path}/{s.sample_id}"
            s.rows.write.mode("overwrite").parquet(s.path)
        self.as_table().coalesce(1).write.mode("overwrite").parquet(f"{path}/_list")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Catalog:
        """A catalogue that ``save`` has written."""
        out = cls(spark)
        for r in spark.read.parquet(f"{path}/_list").collect():
            out._put(StoredSample(r["sample_id"], r["tbl"], tuple(r["phi"]), r["cap"], spark.read.parquet(r["path"]), r["n_rows"], r["n_base"], list(r["caps"]), False, r["path"], dict(zip(r["caps"], r["level_rows"], strict=True))))
        return out
