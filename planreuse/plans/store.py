"""A Parquet store of fragments, by name and batch, with a manifest; and jobs rewritten to read it."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse.plans.catalog import Catalog, build_job


@dataclass
class FragmentStore:
    """Fragments under root/name/batch=...; a fragment is computed once per batch and read by every job of that batch."""

    spark: SparkSession
    root: str
    manifest: dict[tuple[str, str], dict] = field(default_factory=dict)

    def path(self, name: str, batch: str) -> str:
        return f"{self.root.rstrip('/')}/{name.replace(':', '_').replace('#', '')}/batch={batch}"

    def materialize(self, name: str, df: DataFrame, batch: str = "0") -> dict:
        if (name, batch) not in self.manifest:
            path = self.path(name, batch)
            df.write.mode("overwrite").parquet(path)  # a lost attempt leaves nothing that is read
            self.manifest[name, batch] = {"path": path, "schema": df.schema}
        return self.manifest[name, batch]

    def read(self, name: str, batch: str = "0") -> DataFrame | None:
        row = self.manifest.get((name, batch))
        return None if row is None else self.spark.read.schema(row["schema"]).parquet(row["path"])


def with_store(c: Catalog, store: FragmentStore, chosen: set[str], batch: str = "0") -> Catalog:
    """The same catalog, with chosen inner nodes read from the store instead of computed."""
    return Catalog(c.spark, c.sf_dir, lambda name: store.read(name, batch) if name in chosen else None)


def refresh_plan(fragments: DataFrame, batches: DataFrame, stored: DataFrame) -> DataFrame:
    """(frag_id, batch) to store: fragments (frag_id, input) against new batches (input, batch), less what the store has (frag_id, batch)."""
    due = fragments.join(batches, "input").select("frag_id", "batch").distinct()
    return due.join(stored, ["frag_id", "batch"], "left_anti")


def recurring_jobs(jobs: DataFrame, template: str, time: str) -> DataFrame:
    """(template, period, share): the most frequent gap between runs of a template, in whole units of `time`, and how many gaps it explains."""
    from pyspark.sql import Window

    w = Window.partitionBy(template).orderBy(time)
    gaps = jobs.select(template, time).distinct().withColumn("gap", F.col(time) - F.lag(time).over(w)).where("gap is not null")
    n = gaps.groupBy(template, "gap").agg(F.count(F.lit(1)).alias("n"))
    best = n.groupBy(template).agg(F.max(F.struct("n", (-F.col("gap")).alias("g"))).alias("b"), F.sum("n").alias("all"))
    return best.select(template, (-F.col("b.g")).alias("period"), F.round(F.col("b.n") / F.col("all"), 6).alias("share"))


def fragment_stats(nodes: DataFrame, observed: DataFrame, estimated: DataFrame) -> DataFrame:
    """Observed cost of a fragment where some run recorded it, else the optimizer's estimate: (frag_id, work, source)."""
    o = observed.groupBy("frag_id").agg(F.max("work").alias("observed"))
    return nodes.select("frag_id").distinct().join(o, "frag_id", "left").join(estimated, "frag_id", "left").select("frag_id", F.coalesce("observed", "estimate").alias("work"), F.when(F.col("observed").isNotNull(), "observed").otherwise("estimate").alias("source"))


def job_result(c: Catalog, template: str, params: tuple) -> DataFrame:
    """A job's rows as one hashable text column, for comparing a rewritten job with its original."""
    df = build_job(c, template, params)
    return df.select(F.to_json(F.struct(*df.columns)).alias("row"))
