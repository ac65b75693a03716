"""Graphs made from the given tables, each also as DuckDB statements of its vertices and edges."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from ..model.graph import LabeledGraph
from .nearest import nearest


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def rnd(spark: SparkSession, sf_dir: str, v: int = 500, degree: int = 2, labels: int = 80) -> LabeledGraph:
    """Random background graph: ends of the first v * degree / 2 line items by modular arithmetic on their keys."""
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    rows = table(spark, sf_dir, "lineitem").select(*keys).orderBy(*keys).limit(v * degree // 2)
    a = (F.lit(31) * F.col("l_partkey") + F.col("l_linenumber")) % v
    b = (F.lit(17) * F.col("l_orderkey") + F.col("l_suppkey")) % v
    vertices = spark.range(v).select(F.col("id").alias("vid"), rnd_label(F.col("id"), labels).alias("label"))
    return LabeledGraph.of(vertices, rows.select(a.alias("src"), b.alias("dst")))


def rnd_label(vid: Column, labels: int) -> Column:
    return F.concat(F.lit("r"), F.lpad(((vid * 37) % labels).cast("string"), 3, "0"))


def rnd_sql(v: int = 500, degree: int = 2, labels: int = 80) -> tuple[str, str]:
    return (
        f"select 0 as gid, range as vid, 'r' || lpad(((range * 37) % {labels})::varchar, 3, '0') as label from range({v})",
        f"""select distinct 0 as gid, least(a, b) as src, greatest(a, b) as dst from (
            select (31 * l_partkey + l_linenumber) % {v} as a, (17 * l_orderkey + l_suppkey) % {v} as b from (
                select * from lineitem order by l_orderkey, l_linenumber, l_partkey, l_suppkey limit {v * degree // 2})) where a <> b""",
    )


def knn(spark: SparkSession, sf_dir: str, k: int = 2) -> LabeledGraph:
    """The k nearest vectors of each by cosine, exact."""
    e = table(spark, sf_dir, "embeddings")
    best = nearest(e.select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("x")), k)
    vertices = e.select(F.col("vec_id").alias("vid"), F.concat(F.lit("c"), F.col("label").cast("string")).alias("label"))
    return LabeledGraph.of(vertices, best.select(F.col("a").alias("src"), F.col("b").alias("dst")))


def knn_sql(k: int = 2) -> tuple[str, str]:
    return (
        "select 0 as gid, vec_id as vid, 'c' || label::varchar as label from embeddings",
        f"""select distinct 0 as gid, least(a, b) as src, greatest(a, b) as dst from (
            select x.vec_id as a, y.vec_id as b, row_number() over (partition by x.vec_id order by
                round(list_inner_product(x.embedding::double[], y.embedding::double[]) / (sqrt(list_inner_product(x.embedding::double[], x.embedding::double[])) * sqrt(list_inner_product(y.embedding::double[], y.embedding::double[]))), 6) desc, y.vec_id) as n
            from embeddings x join embeddings y on x.vec_id <> y.vec_id) where n <= {k}""",
    )


PART_BASE = 1_000_000


def sup(spark: SparkSession, sf_dir: str, edge_labels: bool = False) -> LabeledGraph:
    """Suppliers and parts that a large returned line joins; optionally with the line's status as edge label."""
    lines = table(spark, sf_dir, "lineitem").where("l_quantity >= 49 and l_returnflag = 'R'")
    pick = [F.col("l_suppkey").alias("src"), (F.col("l_partkey") + PART_BASE).alias("dst")]
    edges = lines.select(*pick, F.col("l_linestatus").alias("elabel")) if edge_labels else lines.select(*pick)
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("vid"), F.concat(F.lit("n"), (F.col("s_nationkey") % 5).cast("string")).alias("label"))
    p = table(spark, sf_dir, "part").select((F.col("p_partkey") + PART_BASE).alias("vid"), F.col("p_type").alias("label"))
    return LabeledGraph.of(s.unionByName(p), edges)


def sup_sql() -> tuple[str, str]:
    return (
        f"select 0 as gid, s_suppkey as vid, 'n' || (s_nationkey % 5)::varchar as label from supplier union all select 0, p_partkey + {PART_BASE}, p_type from part",
        f"select distinct 0 as gid, l_suppkey as src, l_partkey + {PART_BASE} as dst from lineitem where l_quantity >= 49 and l_returnflag = 'R'",
    )


LENGTH_BASE = 100


def conv(spark: SparkSession, sf_dir: str, min_turns: int = 1, apart: bool = False) -> LabeledGraph:
    """One graph a conversation: turns in a chain by role, each with a twig for its text's length; short ones may be left out.

    A twig's id is its turn's plus LENGTH_BASE, as in the SQL, and so is another turn's in conversations of more turns than that: these
    are no trees then, and vertices have two labels. apart gives twigs ids below zero, so that all conversations are trees."""
    t = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("gid"), F.col("turn").alias("vid"), "role", F.length("text").alias("n"))
    if min_turns > 1:
        t = t.join(t.groupBy("gid").agg(F.count("*").alias("c")).where(F.col("c") >= min_turns), "gid", "left_semi")
    size = F.when(F.col("n") < 50, "len1").when(F.col("n") < 200, "len2").otherwise("len3")
    twig = -F.col("vid") - 1 if apart else F.col("vid") + LENGTH_BASE
    v = t.select("gid", "vid", F.col("role").alias("label")).unionByName(t.select("gid", twig.alias("vid"), size.alias("label")))
    before = F.lag("vid").over(W.partitionBy("gid").orderBy("vid"))
    chain = t.select("gid", before.alias("src"), F.col("vid").alias("dst")).where("src is not null")
    return LabeledGraph.of(v, chain.unionByName(t.select("gid", F.col("vid").alias("src"), twig.alias("dst"))))


def conv_sql() -> tuple[str, str]:
    return (
        f"""select conv_id as gid, turn as vid, role as label from conversations union all
            select conv_id, turn + {LENGTH_BASE}, case when length(text) < 50 then 'len1' when length(text) < 200 then 'len2' else 'len3' end from conversations""",
        f"""select * from (select conv_id as gid, lag(turn) over (partition by conv_id order by turn) as src, turn as dst from conversations) where src is not null
            union all select conv_id, turn, turn + {LENGTH_BASE} from conversations""",
    )


def level(n: Column) -> Column:
    """Strength of a twig: 1 for 1-2, 2 for 3-4, 3 from 5."""
    return F.when(n <= 2, "1").when(n <= 4, "2").otherwise("3")


LEVEL_SQL = "case when {0} <= 2 then '1' when {0} <= 4 then '2' else '3' end"


def timeline(buckets: DataFrame, twigs: DataFrame, name: str) -> LabeledGraph:
    """buckets (gid, b): chained time nodes, all labelled `name`; twigs (gid, b, label): one leaf each."""
    chain = buckets.select("gid", F.lag("b").over(W.partitionBy("gid").orderBy("b")).alias("src"), F.col("b").alias("dst")).where("src is not null")
    leaf = twigs.select("gid", "b", "label", (F.lit(100_000) + F.row_number().over(W.partitionBy("gid").orderBy("b", "label"))).cast("long").alias("vid"))
    v = buckets.select("gid", F.col("b").alias("vid"), F.lit(name).alias("label")).unionByName(leaf.select("gid", "vid", "label"))
    return LabeledGraph.of(v, chain.unionByName(leaf.select("gid", F.col("b").alias("src"), F.col("vid").alias("dst"))))


def timeline_sql(buckets: str, twigs: str, name: str) -> tuple[str, str]:
    leaf = f"select gid, b, label, 100000 + row_number() over (partition by gid order by b, label) as vid from ({twigs})"
    return (
        f"select gid, b as vid, '{name}' as label from ({buckets}) union all select gid, vid, label from ({leaf})",
        f"select * from (select gid, lag(b) over (partition by gid order by b) as src, b as dst from ({buckets})) where src is not null union all select gid, b, vid from ({leaf})",
    )


def events_timeline(spark: SparkSession, sf_dir: str, days: int, name: str, n: int) -> LabeledGraph:
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("gid"), (F.datediff("ts", F.lit("2024-01-01")) / days).cast("long").alias("b"), "event_type")
    buckets = e.select("gid").distinct().select("gid", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("b"))
    twigs = e.groupBy("gid", "b", "event_type").agg(F.count("*").alias("n")).select("gid", "b", F.concat("event_type", level(F.col("n"))).alias("label"))
    return timeline(buckets, twigs, name)


def events_timeline_sql(days: int, name: str, n: int) -> tuple[str, str]:
    twigs = f"select gid, b, event_type || {LEVEL_SQL.format('n')} as label from (select user_id as gid, date_diff('day', timestamp '2024-01-01', ts) // {days} as b, event_type, count(*) as n from events group by all)"
    return timeline_sql(f"select gid, range as b from (select distinct user_id as gid from events), range({n})", twigs, name)


def week(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    return events_timeline(spark, sf_dir, 7, "week", 5)


def week_sql() -> tuple[str, str]:
    return events_timeline_sql(7, "week", 5)


def day(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    return events_timeline(spark, sf_dir, 1, "day", 30)


def day_sql() -> tuple[str, str]:
    return events_timeline_sql(1, "day", 30)


#: Classes by the number of a part's lines so far.
CLASSES = (("P", 50), ("S", 20), ("J", 10), ("B", 5))


def career(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """One graph a customer: a node a year from first to last order; twigs class the parts bought by their lines up to that year."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("gid"), F.year("o_orderdate").cast("long").alias("b"))
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", F.year("l_shipdate").cast("long").alias("y"))
    span = orders.groupBy("gid").agg(F.min("b").alias("lo"), F.max("b").alias("hi"))
    buckets = span.select("gid", F.explode(F.sequence("lo", "hi")).alias("b"))
    # Lines of a part up to a year: an as-of join of purchases with yearly running counts.
    yearly = lines.groupBy("l_partkey", "y").agg(F.count("*").alias("c"))
    running = yearly.select("l_partkey", "y", F.sum("c").over(W.partitionBy("l_partkey").orderBy("y").rowsBetween(W.unboundedPreceding, W.currentRow)).alias("so_far"))
    bought = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).select("gid", "b", "l_partkey").distinct()
    both = bought.select("l_partkey", F.col("b").alias("y"), "gid", F.lit(None).cast("long").alias("so_far"), F.lit(1).alias("o")).unionByName(
        running.select("l_partkey", "y", F.lit(None).cast("long").alias("gid"), "so_far", F.lit(0).alias("o"))
    )
    last = F.last("so_far", ignorenulls=True).over(W.partitionBy("l_partkey").orderBy("y", "o").rowsBetween(W.unboundedPreceding, W.currentRow))
    seen = both.withColumn("so_far", F.coalesce(last, F.lit(0))).where("o = 1")
    kind = F.lit(None).cast("string")
    for name, least in reversed(CLASSES):
        kind = F.when(F.col("so_far") >= least, name).otherwise(kind)
    twigs = seen.select("gid", F.col("y").alias("b"), kind.alias("kind"), "l_partkey").where("kind is not null").groupBy("gid", "b", "kind").agg(F.count_distinct("l_partkey").alias("n"))
    return timeline(buckets, twigs.select("gid", "b", F.concat("kind", level(F.col("n"))).alias("label")), "year")


def career_sql() -> tuple[str, str]:
    kind = "case " + " ".join(f"when so_far >= {least} then '{name}'" for name, least in CLASSES) + " end"
    bought = "select distinct o_custkey as gid, year(o_orderdate)::bigint as b, l_partkey from orders join lineitem on o_orderkey = l_orderkey"
    seen = f"select gid, b, l_partkey, (select count(*) from lineitem l where l.l_partkey = p.l_partkey and year(l.l_shipdate) <= p.b) as so_far from ({bought}) p"
    twigs = f"select gid, b, kind || {LEVEL_SQL.format('n')} as label from (select gid, b, {kind} as kind, count(distinct l_partkey) as n from ({seen}) group by all) where kind is not null"
    buckets = "select gid, unnest(range(lo, hi + 1)) as b from (select o_custkey as gid, min(year(o_orderdate)) as lo, max(year(o_orderdate)) as hi from orders group by 1)"
    return timeline_sql(buckets, twigs, "year")


def geo(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """A tree for each region: region, its nations, their customers."""
    r = table(spark, sf_dir, "region").select(F.col("r_regionkey").cast("long").alias("gid"), F.lit(0).cast("long").alias("vid"), F.col("r_name").alias("label"))
    n = table(spark, sf_dir, "nation").select(F.col("n_regionkey").cast("long").alias("gid"), (F.col("n_nationkey") + 1).cast("long").alias("vid"), F.lit("nation").alias("label"), "n_nationkey")
    c = table(spark, sf_dir, "customer").join(n.select("gid", F.col("vid").alias("up"), "n_nationkey"), F.col("c_nationkey") == F.col("n_nationkey"))
    c = c.select("gid", (F.col("c_custkey") + 1000).alias("vid"), F.col("c_mktsegment").alias("label"), "up")
    edges = n.select("gid", F.lit(0).cast("long").alias("src"), F.col("vid").alias("dst")).unionByName(c.select("gid", F.col("up").alias("src"), F.col("vid").alias("dst")))
    return LabeledGraph.of(r.unionByName(n.drop("n_nationkey")).unionByName(c.drop("up")), edges)


def geo_sql() -> tuple[str, str]:
    return (
        """select r_regionkey as gid, 0 as vid, r_name as label from region union all select n_regionkey, n_nationkey + 1, 'nation' from nation
            union all select n_regionkey, c_custkey + 1000, c_mktsegment from customer join nation on c_nationkey = n_nationkey""",
        """select n_regionkey as gid, 0 as src, n_nationkey + 1 as dst from nation union all
            select n_regionkey, c_nationkey + 1, c_custkey + 1000 from customer join nation on c_nationkey = n_nationkey""",
    )


@dataclass(frozen=True)
class Fixture:
    build: object
    sql: object
    transactions: bool


FIXTURES = {
    "rnd": Fixture(rnd, rnd_sql, False), "knn": Fixture(knn, knn_sql, False), "sup": Fixture(sup, sup_sql, False), "conv": Fixture(conv, conv_sql, True),
    "week": Fixture(week, week_sql, True), "day": Fixture(day, day_sql, True), "career": Fixture(career, career_sql, True), "geo": Fixture(geo, geo_sql, True),
}
