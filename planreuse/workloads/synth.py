"""Synthetic graphs: hashed draws, so that a configuration is one graph on any engine and machine."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planreuse.graph import Graph, with_bounds


@dataclass(frozen=True)
class SynthConfig:
    """Defaults: 25 fragments, fragments over jobs 0.6, cap 0.8 of the number of fragments, each fragment relevant to 10 jobs on average, clash probability 0.2, costs and gains uniform in 1..10."""

    n_fragments: int = 25
    fragment_job_ratio: float = 0.6
    ratio_reading: str = "quotient"
    cap_ratio: float = 0.8
    relevant: int = 10
    clash_prob: float = 0.2
    cost_max: int = 10
    gain_max: int = 10
    seed: int = 42

    @property
    def n_jobs(self) -> int:
        r = self.fragment_job_ratio
        return max(1, round(self.n_fragments / r if self.ratio_reading == "quotient" else self.n_fragments * r))

    @property
    def cap(self) -> int:
        return round(self.cap_ratio * self.n_fragments)

    @property
    def link_prob(self) -> float:
        return min(1.0, self.relevant / self.n_jobs)


def _draw(seed: int, kind: str, *ids: str):
    key = F.concat_ws(":", F.lit(str(seed)), F.lit(kind), *(F.col(i).cast("string") for i in ids))
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long")


def synth_links(spark: SparkSession, c: SynthConfig) -> DataFrame:
    """(job_id, frag_id, gain). Small graphs draw every pair; beyond, each fragment draws `relevant` jobs, so the work grows with the links."""
    frags = spark.range(c.n_fragments).withColumnRenamed("id", "frag_id")
    if c.n_fragments * c.n_jobs <= 2_000_000:
        pairs = frags.withColumn("job_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(c.n_jobs - 1).cast("long"))))
        pairs = pairs.where(_draw(c.seed, "link", "job_id", "frag_id") / F.lit(4294967296.0) < c.link_prob)
    else:
        pairs = frags.withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(c.relevant)))).withColumn("job_id", F.pmod(_draw(c.seed, "job", "frag_id", "i"), F.lit(c.n_jobs))).select("job_id", "frag_id").distinct()
    return pairs.select("job_id", "frag_id", (1 + F.pmod(_draw(c.seed, "gain", "job_id", "frag_id"), F.lit(c.gain_max))).cast("long").alias("gain"))


def synth_graph(spark: SparkSession, c: SynthConfig = SynthConfig()) -> Graph:
    links = synth_links(spark, c)
    frags = spark.range(c.n_fragments).withColumnRenamed("id", "frag_id").select("frag_id", (1 + F.pmod(_draw(c.seed, "cost", "frag_id"), F.lit(c.cost_max))).cast("long").alias("foot"))
    a = links.select("job_id", F.col("frag_id").alias("lo"))
    b = links.select("job_id", F.col("frag_id").alias("hi"))
    clashes = a.join(b, "job_id").where("lo < hi").where(_draw(c.seed, "clash", "lo", "hi") / F.lit(4294967296.0) < c.clash_prob)
    jobs = links.groupBy("job_id").agg(F.sum("gain").alias("cost")).select("job_id", F.col("job_id").alias("user_id"), F.lit(0).alias("unit_id"), F.lit(1).cast("long").alias("weight"), "cost")
    return Graph(jobs, with_bounds(frags, links), links.withColumn("clash_class", F.lit(None).cast("string")), clashes.select("job_id", "lo", "hi"))


def synth_sql(c: SynthConfig = SynthConfig()) -> str:
    def draw(kind: str, *ids: str) -> str:
        return f"CAST(('0x' || substr(md5('{c.seed}:{kind}:' || {" || ':' || ".join(f'CAST({i} AS VARCHAR)' for i in ids)}), 1, 8)) AS BIGINT)"

    return f"""f AS (SELECT range AS frag_id FROM range({c.n_fragments})), j AS (SELECT range AS job_id FROM range({c.n_jobs})),
links AS (SELECT job_id, frag_id, CAST(1 + {draw('gain', 'job_id', 'frag_id')} % {c.gain_max} AS BIGINT) AS gain FROM j, f WHERE {draw('link', 'job_id', 'frag_id')} / 4294967296.0 < {c.link_prob}),
fragments AS (SELECT frag_id, CAST(1 + {draw('cost', 'frag_id')} % {c.cost_max} AS BIGINT) AS foot, CAST(sum(gain) AS BIGINT) AS best, count(*) AS n_jobs FROM links GROUP BY frag_id),
clashes AS (SELECT a.job_id, a.frag_id AS lo, b.frag_id AS hi FROM links a JOIN links b ON a.job_id = b.job_id AND a.frag_id < b.frag_id WHERE {draw('clash', 'a.frag_id', 'b.frag_id')} / 4294967296.0 < {c.clash_prob})"""
