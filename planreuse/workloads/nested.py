"""Carriers with true nesting: conversation prefixes (chains), document lines (pairs), page addresses (trees), event aggregates.

Each returns a Graph whose fragments are hashed texts, numbered by the leading
bits of their digest, and an interval table (job_id, frag_id, pre, post) where
nesting is by intervals.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planreuse.graph import Graph, repeated_only, with_bounds
from planreuse.tables import table


def number(text):
    """52 leading bits of md5: a positive id that both engines give alike."""
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long")


def number_sql(text: str) -> str:
    return f"CAST(('0x' || substr(md5({text}), 1, 13)) AS BIGINT)"


def _ordered(met: DataFrame) -> DataFrame:
    return met.select("job_id", F.least("u", "v").alias("lo"), F.greatest("u", "v").alias("hi")).distinct()


def chain_clashes(own: DataFrame) -> DataFrame:
    """Any two of a job: every fragment meets the ones before it in order of id. As many rows as pairs; solvers that know the clash class need none."""
    w = Window.partitionBy("job_id").orderBy("frag_id").rowsBetween(Window.unboundedPreceding, -1)
    return own.withColumn("los", F.collect_list("frag_id").over(w)).select("job_id", F.explode("los").alias("lo"), F.col("frag_id").alias("hi"))


def _graph(nodes: DataFrame, clashes, chain: bool = False) -> Graph:
    """nodes: job_id, frag_id, gain, foot and what clashes() needs, which is given the shared fragments; chain: all of a job's fragments clash, which is one class."""
    own = repeated_only(nodes).where("gain >= 1")
    links = own.select("job_id", "frag_id", "gain", F.lit("chain" if chain else None).cast("string").alias("clash_class"))
    frags = own.groupBy("frag_id").agg(F.greatest(F.max("foot"), F.lit(1)).cast("long").alias("foot"))
    jobs = nodes.groupBy("job_id").agg(F.sum("gain").alias("cost")).select("job_id", F.col("job_id").alias("user_id"), F.lit(0).alias("unit_id"), F.lit(1).cast("long").alias("weight"), "cost")
    return Graph(jobs, with_bounds(frags, links), links, clashes(own))


def prefix_nodes(spark: SparkSession, sf_dir: str, bucket: int = 300) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").where("conv_id is not null and turn is not null")
    w = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, 0)
    token = F.concat_ws(":", "role", F.expr(f"length(text) div {bucket}").cast("string"))
    seq = turns.select(F.col("conv_id").alias("job_id"), "turn", F.concat_ws("|", F.collect_list(token).over(w)).alias("p"), F.sum(F.length("text")).over(w).alias("chars"), F.count(F.lit(1)).over(w).alias("turns"))
    return seq.select("job_id", number(F.col("p")).alias("frag_id"), (F.col("chars") - F.col("turns")).cast("long").alias("gain"), F.col("chars").alias("foot"), F.col("turns").alias("depth"))


def prefix_graph(spark: SparkSession, sf_dir: str, bucket: int = 300) -> Graph:
    """Any two prefixes of a conversation clash."""
    return _graph(prefix_nodes(spark, sf_dir, bucket), chain_clashes, chain=True)


PREFIX_SQL = f"""pn AS (SELECT conv_id AS job_id, string_agg(role || ':' || CAST(length(text) // 300 AS VARCHAR), '|') OVER w AS p, sum(length(text)) OVER w AS chars, count(*) OVER w AS turns FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS UNBOUNDED PRECEDING)),
nodes AS (SELECT job_id, {number_sql('p')} AS frag_id, CAST(chars - turns AS BIGINT) AS gain, CAST(chars AS BIGINT) AS foot FROM pn)"""


def line_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each non-blank line of a document and each pair of adjacent ones; a line that repeats counts once per document."""
    docs = table(spark, sf_dir, "documents").where("doc_id is not null and text is not null")
    lines = docs.select(F.col("doc_id").alias("job_id"), F.filter(F.transform(F.split("text", "\n"), lambda x: F.trim(x)), lambda x: x != "").alias("l"))  # F.trim itself would get the index as what to trim
    one = lines.select("job_id", F.explode("l").alias("x")).select("job_id", F.md5("x").alias("x"), F.lit(None).cast("string").alias("y"), F.length("x").alias("n"))
    two = lines.select("job_id", F.explode(F.expr("zip_with(slice(l, 1, greatest(size(l) - 1, 0)), slice(l, 2, size(l)), (a, b) -> struct(a, b))")).alias("z")).select("job_id", F.md5("z.a").alias("x"), F.md5("z.b").alias("y"), (F.length("z.a") + F.length("z.b")).alias("n"))
    all_ = one.unionByName(two).distinct()
    return all_.select("job_id", number(F.concat_ws("+", "x", "y")).alias("frag_id"), (F.col("n") - 8).cast("long").alias("gain"), F.col("n").cast("long").alias("foot"), "x", "y")


def line_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """A pair clashes with each of its lines; so does a line that also stands alone elsewhere in the document."""

    def met(own: DataFrame) -> DataFrame:
        one = own.where("y is null").select("job_id", "x", F.col("frag_id").alias("u"))
        two = own.where("y is not null").select("job_id", F.explode(F.array_distinct(F.array("x", "y"))).alias("x"), F.col("frag_id").alias("v"))
        return _ordered(one.join(two, ["job_id", "x"]))

    return _graph(line_nodes(spark, sf_dir), met)


LINES_SQL = f"""ll AS (SELECT doc_id AS job_id, list_filter(list_transform(string_split(text, chr(10)), lambda x: trim(x, ' ')), lambda x: x <> '') AS l FROM documents WHERE text IS NOT NULL),
pieces AS (SELECT DISTINCT * FROM (SELECT job_id, md5(x) AS x, CAST(NULL AS VARCHAR) AS y, length(x) AS n FROM (SELECT job_id, unnest(l) AS x FROM ll)
 UNION ALL SELECT job_id, md5(l[i]), md5(l[i + 1]), length(l[i]) + length(l[i + 1]) FROM (SELECT job_id, l, unnest(range(1, len(l))) AS i FROM ll))),
nodes AS (SELECT job_id, {number_sql("concat_ws('+', x, y)")} AS frag_id, CAST(n - 8 AS BIGINT) AS gain, CAST(n AS BIGINT) AS foot FROM pieces)"""


def url_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Domain, host, and host with first path segment of each page; deeper levels save more and cost more."""
    p = table(spark, sf_dir, "pages").where("page_id is not null and url is not null")
    bare = F.regexp_replace(F.regexp_replace("url", "^[a-z]+://", ""), "[?#].*$", "")
    p = p.select(F.col("page_id").alias("job_id"), F.split(bare, "/").alias("s"), F.length("html").alias("n"))
    host = F.col("s")[0]
    levels = F.array(*(F.struct(F.lit(i).alias("level"), k.alias("k")) for i, k in ((1, F.substring_index(host, ".", -2)), (2, host), (3, F.concat_ws("/", host, F.get("s", F.lit(1)))))))
    x = p.select("job_id", "n", F.explode(levels).alias("z")).select("job_id", "n", "z.level", "z.k")
    mean = x.groupBy("level", "k").agg(F.expr("sum(n) div count(1)").alias("mean"))
    x = x.join(mean, ["level", "k"])
    return x.select("job_id", number(F.concat_ws("#", F.col("level").cast("string"), "k")).alias("frag_id"), F.expr("cast(n * level div 3 as bigint)").alias("gain"), F.expr("cast(10 * mean * level div 3 as bigint)").alias("foot"), "level")


def url_graph(spark: SparkSession, sf_dir: str) -> Graph:
    return _graph(url_nodes(spark, sf_dir), chain_clashes, chain=True)


def url_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(job_id, frag_id, pre, post): the shallower level holds the deeper one."""
    return url_nodes(spark, sf_dir).select("job_id", "frag_id", F.col("level").alias("pre"), (10 - F.col("level")).alias("post"))


URL_SQL = f"""u1 AS (SELECT page_id AS job_id, string_split(regexp_replace(regexp_replace(url, '^[a-z]+://', ''), '[?#].*$', ''), '/') AS s, length(html) AS n FROM pages WHERE url IS NOT NULL),
u2 AS (SELECT job_id, n, 1 AS level, array_to_string(list_slice(string_split(s[1], '.'), -2, -1), '.') AS k FROM u1 UNION ALL SELECT job_id, n, 2, s[1] FROM u1 UNION ALL SELECT job_id, n, 3, concat_ws('/', s[1], s[2]) FROM u1),
u3 AS (SELECT u2.*, sum(n) OVER (PARTITION BY level, k) // count(*) OVER (PARTITION BY level, k) AS mean FROM u2),
nodes AS (SELECT job_id, {number_sql("concat_ws('#', CAST(level AS VARCHAR), k)")} AS frag_id, CAST(n * level // 3 AS BIGINT) AS gain, CAST(10 * mean * level // 3 AS BIGINT) AS foot FROM u3)"""


def event_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Jobs are a user's hours; fragments are a day's aggregate of an event type, and of a type and key within it."""
    e = table(spark, sf_dir, "events").where("user_id is not null and ts is not null")
    e = e.select(F.concat_ws(":", F.col("user_id").cast("string"), F.date_format("ts", "yyyyMMddHH")).alias("j"), F.date_format("ts", "yyyyMMdd").alias("day"), F.date_format("ts", "yyyyMMddHH").alias("hour"), "event_type", F.get_json_object("props", "$.k").alias("k"), F.round(F.abs(F.coalesce("value", F.lit(0.0))) * 100).cast("long").alias("cents"))
    levels = F.array(*(F.struct(F.lit(i).alias("level"), k.alias("key")) for i, k in ((1, F.concat_ws("/", "day", "event_type")), (2, F.concat_ws("/", "day", "event_type", "k")))))
    x = e.select("j", "hour", "cents", "event_type", F.explode(levels).alias("z"))
    x = x.groupBy(number(F.col("j")).alias("job_id"), "hour", "event_type", "z.level", "z.key").agg(F.sum("cents").alias("cents"), F.count(F.lit(1)).alias("n"))
    size = x.groupBy("key").agg(F.sum("n").alias("foot"))
    return x.join(size, "key").select("job_id", number(F.col("key")).alias("frag_id"), (F.col("cents") * F.col("level")).alias("gain"), "foot", "event_type", "level", "hour")


def event_graph(spark: SparkSession, sf_dir: str) -> Graph:
    def met(own: DataFrame) -> DataFrame:
        whole = own.where("level = 1").select("job_id", "event_type", F.col("frag_id").alias("u"))
        parts = own.where("level = 2").select("job_id", "event_type", F.col("frag_id").alias("v"))
        return _ordered(whole.join(parts, ["job_id", "event_type"]))

    return _graph(event_nodes(spark, sf_dir), met)


EVENTS_SQL = f"""e1 AS (SELECT CAST(user_id AS VARCHAR) || ':' || strftime(ts, '%Y%m%d%H') AS j, strftime(ts, '%Y%m%d') AS day, event_type, json_extract_string(props, '$.k') AS k, CAST(round(abs(coalesce(value, 0)) * 100) AS BIGINT) AS cents FROM events),
e2 AS (SELECT {number_sql('j')} AS job_id, cents, 1 AS level, day || '/' || event_type AS key FROM e1 UNION ALL SELECT {number_sql('j')}, cents, 2, concat_ws('/', day, event_type, k) FROM e1),
e3 AS (SELECT job_id, level, key, sum(cents) AS cents, count(*) AS n FROM e2 GROUP BY ALL),
e4 AS (SELECT *, sum(n) OVER (PARTITION BY key) AS foot FROM e3),
nodes AS (SELECT job_id, {number_sql('key')} AS frag_id, CAST(cents * level AS BIGINT) AS gain, CAST(foot AS BIGINT) AS foot FROM e4)"""
