"""Job templates over the given tables, built from shared inner nodes that a store can stand in for."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planreuse.tables import table

NodeReader = Callable[[str], DataFrame | None]


@dataclass
class Catalog:
    """node(name, builder): the inner node, or what a store holds for it."""

    spark: SparkSession
    sf_dir: str
    stored: NodeReader = lambda name: None
    schemas: dict = field(default_factory=dict)  # by table, read once: each read would otherwise run a Spark job for it

    def t(self, name: str) -> DataFrame:
        if name not in self.schemas:
            self.schemas[name] = table(self.spark, self.sf_dir, name).schema
        return table(self.spark, self.sf_dir, name, self.schemas[name])

    def node(self, name: str, build: Callable[[], DataFrame]) -> DataFrame:
        found = self.stored(name)
        return build() if found is None else found

    # inner nodes
    def orders_by_status(self, status: str) -> DataFrame:
        return self.node(f"orders:{status}", lambda: self.t("orders").where(F.col("o_orderstatus") == status))

    def lines_by_status(self, status: str) -> DataFrame:
        return self.node(f"lines:{status}", lambda: self.t("lineitem").join(self.orders_by_status(status), F.col("l_orderkey") == F.col("o_orderkey")))

    def lines_with_nation(self, status: str) -> DataFrame:
        def build() -> DataFrame:
            c = self.t("customer").join(F.broadcast(self.t("nation")), F.col("c_nationkey") == F.col("n_nationkey"))
            return self.lines_by_status(status).join(c, F.col("o_custkey") == F.col("c_custkey"))

        return self.node(f"nation:{status}", build)

    def yearly_lines(self, year: int) -> DataFrame:
        return self.node(f"year:{year}", lambda: self.t("lineitem").where(F.year("l_shipdate") == year))

    def brand_lines(self, year: int, brand: str) -> DataFrame:
        return self.node(f"brand:{year}:{brand}", lambda: self.yearly_lines(year).join(self.t("part").where(F.col("p_brand") == brand), F.col("l_partkey") == F.col("p_partkey")))

    def supplier_lines(self, year: int) -> DataFrame:
        def build() -> DataFrame:
            s = self.t("supplier").join(F.broadcast(self.t("nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(self.t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
            return self.yearly_lines(year).join(s, F.col("l_suppkey") == F.col("s_suppkey"))

        return self.node(f"supplier:{year}", build)

    def daily_events(self) -> DataFrame:
        return self.node("daily", lambda: self.t("events").groupBy(F.col("ts").cast("date").alias("day"), "event_type").agg(F.count(F.lit(1)).alias("n")))

    def event_keys(self) -> DataFrame:
        return self.node("keys", lambda: self.t("events").withColumn("k", F.get_json_object("props", "$.k").cast("long")))

    def labelled(self) -> DataFrame:
        return self.node("labelled", lambda: self.t("documents").join(self.t("labels"), "doc_id"))

    def document_lines(self) -> DataFrame:
        return self.node("doclines", lambda: self.t("documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where("trim(line) <> ''").distinct())

    def talk(self) -> DataFrame:
        return self.node("talk", lambda: self.t("conversations").groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"), F.sum(F.length("text")).alias("chars")))

    def hosts(self) -> DataFrame:
        return self.node("hosts", lambda: self.t("pages").withColumn("host", F.regexp_extract("url", "://([^/?#]+)", 1)))

    def norms(self) -> DataFrame:
        return self.node("norms", lambda: self.t("embeddings").select("vec_id", "label", F.expr("sqrt(aggregate(embedding, 0D, (a, x) -> a + x * x))").alias("norm")))


def cents() -> F.Column:
    return F.sum(F.round(F.col("l_extendedprice") * 100).cast("long"))


#: template -> (builder, names of its parameters)
TEMPLATES: dict[str, tuple[Callable[..., DataFrame], tuple[str, ...]]] = {
    "J1": (lambda c, status: c.lines_by_status(status).groupBy("o_custkey").agg(cents().alias("cents")), ("status",)),
    "J2": (lambda c, status: c.lines_with_nation(status).groupBy("n_name").agg(cents().alias("cents")), ("status",)),
    "J3": (lambda c, status: c.lines_with_nation(status).rollup("n_name", "c_mktsegment").agg(cents().alias("cents")), ("status",)),
    "J4": (lambda c, status: c.lines_with_nation(status).groupBy("n_regionkey", "o_custkey").agg(cents().alias("cents")).withColumn("k", F.row_number().over(Window.partitionBy("n_regionkey").orderBy(F.desc("cents"), "o_custkey"))).where("k <= 10"), ("status",)),
    "J5": (lambda c, status: c.lines_by_status(status).where(F.datediff("l_shipdate", "o_orderdate") > 90).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n")), ("status",)),
    "J6": (lambda c, status: c.orders_by_status(status).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n")), ("status",)),
    "J7": (lambda c, year: c.yearly_lines(year).groupBy("l_returnflag", "l_linestatus").agg(cents().alias("cents")), ("year",)),
    "J8": (lambda c, year, brand: c.brand_lines(year, brand).groupBy("p_type").agg(cents().alias("cents")), ("year", "brand")),
    "J9": (lambda c, year, brand: c.brand_lines(year, brand).groupBy("p_brand").agg(F.max("l_quantity").alias("most"), F.min("l_quantity").alias("least")), ("year", "brand")),
    "J10": (lambda c, year: c.supplier_lines(year).groupBy("n_name").agg(cents().alias("cents")), ("year",)),
    "J11": (lambda c, year: c.supplier_lines(year).groupBy("r_name", "s_suppkey").agg(cents().alias("cents")).withColumn("mean", F.avg("cents").over(Window.partitionBy("r_name"))).where("cents > mean").select("r_name", "s_suppkey"), ("year",)),
    "J12": (lambda c, year, status: c.supplier_lines(year).select("n_name").intersect(c.lines_with_nation(status).select("n_name")), ("year", "status")),
    "J13": (lambda c: c.daily_events(), ()),
    "J14": (lambda c: c.daily_events().withColumn("week", F.sum("n").over(Window.partitionBy("event_type").orderBy(F.datediff("day", F.lit("2024-01-01").cast("date"))).rangeBetween(-6, 0))), ()),
    "J15": (lambda c: c.event_keys().groupBy("event_type", "k").agg(F.count(F.lit(1)).alias("n")).withColumn("r", F.row_number().over(Window.partitionBy("event_type").orderBy(F.desc("n"), "k"))).where("r <= 5"), ()),
    "J16": (lambda c: c.event_keys().where("event_type = 'purchase'").select("user_id").distinct().join(c.event_keys().where("event_type = 'error'").select("user_id"), "user_id", "left_anti"), ()),
    "J17": (lambda c: c.event_keys().withColumn("before", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), True).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).where("event_type = 'purchase'").select("event_id", "before"), ()),
    "J18": (lambda c: c.labelled().groupBy("lang").agg(F.sum("quality").alias("good"), F.count(F.lit(1)).alias("n")), ()),
    "J19": (lambda c: c.labelled().cube("lang", "source").agg(F.sum("toxic").alias("toxic"), F.count(F.lit(1)).alias("n")), ()),
    "J20": (lambda c: c.document_lines().join(c.labelled().select("doc_id"), "doc_id").groupBy("line").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), ()),
    "J21": (lambda c: c.document_lines().join(c.t("benchmark").select(F.explode(F.split("text", "\n")).alias("line")).distinct(), "line", "left_semi").select("doc_id").distinct(), ()),
    "J22": (lambda c: c.t("conversations").join(c.talk(), "conv_id").groupBy("role").agg(F.sum("chars").alias("chars"), F.max("turns").alias("turns")), ()),
    "J23": (lambda c: c.hosts().groupBy("host").agg(F.count(F.lit(1)).alias("n")), ()),
    "J24": (lambda c: c.norms().groupBy("label").agg(F.round(F.max("norm"), 6).alias("top")), ()),
}

VALUES: dict[str, list] = {"status": ["F", "O", "P"], "year": list(range(1995, 2002)), "brand": [f"Brand#{i}" for i in range(1, 26)]}


def job_list(n_jobs: int) -> list[tuple[int, str, tuple]]:
    """(job id, template, parameters), skewed by hashed Zipf: low template numbers and early values are asked for most."""
    import hashlib

    def draw(*key: object) -> float:
        return int(hashlib.md5(":".join(map(str, key)).encode()).hexdigest()[:8], 16) / 2**32

    names, out = list(TEMPLATES), []
    for j in range(n_jobs):
        t = names[int((len(names) + 1) ** draw(j, "t")) - 1]
        out.append((j, t, tuple(VALUES[p][min(len(VALUES[p]) - 1, int((len(VALUES[p]) + 1) ** draw(j, p)) - 1)] for p in TEMPLATES[t][1])))
    return out


def build_job(c: Catalog, template: str, params: tuple) -> DataFrame:
    return TEMPLATES[template][0](c, *params)
