"""The relational, scalar and streaming operators around the miner, each on the given tables, each with its DuckDB statement."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from .plans.runtime import shared_dir
from .sources.build import table
from .streaming import timeline


def _t(name):
    return lambda s, d: table(s, d, name)


def _salted(s: SparkSession, d: str) -> DataFrame:
    """A join whose hot keys are spread over salts: the small side is repeated once a salt."""
    salts = 8
    big = table(s, d, "events").select("user_id", "value", F.pmod(F.xxhash64("event_id"), F.lit(salts)).alias("salt"))
    small = table(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return big.join(small, ["user_id", "salt"]).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def _asof(s, d):
    """Every order with its customer's latest event before it, by a running last value over both."""
    o = table(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderkey").alias("id"), (F.dayofyear("o_orderdate")).alias("t"), F.lit(None).cast("long").alias("event_id"), F.lit(1).alias("kind"))
    e = table(s, d, "events").select(F.col("user_id").alias("k"), F.lit(None).cast("long").alias("id"), F.dayofyear("ts").alias("t"), "event_id", F.lit(0).alias("kind"))
    last = F.last("event_id", ignorenulls=True).over(W.partitionBy("k").orderBy("t", "kind", "event_id").rowsBetween(W.unboundedPreceding, W.currentRow))
    return o.unionByName(e).withColumn("before", last).where("kind = 1").groupBy("k").agg(F.count("before").alias("matched"), F.count("*").alias("orders"))


def _interval(s, d):
    """Events of a user within an hour after a click, by day buckets and a residual test."""
    e = table(s, d, "events")
    a = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("ct"), F.explode(F.array(F.to_date("ts"), F.date_add(F.to_date("ts"), 1))).alias("day"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("pt"), F.to_date("ts").alias("day"))
    return a.join(b, ["user_id", "day"]).where("pt >= ct and pt <= ct + interval 1 hour").groupBy("user_id").agg(F.count("*").alias("pairs"))


def _gaps(s, d):
    """Runs of a user's events without a day's gap: lag and a running sum."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(s, d, "events").withColumn("new", (F.col("ts") - F.lag("ts").over(w) > F.expr("interval 1 day")).cast("int"))
    e = e.withColumn("run", F.sum(F.coalesce("new", F.lit(0))).over(w.rowsBetween(W.unboundedPreceding, W.currentRow)))
    return e.groupBy("user_id").agg((F.max("run") + 1).alias("runs"))


def _json(s, d):
    e = table(s, d, "events").select(F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2"))
    return e.groupBy((F.col("k") % 10).alias("digit")).agg(F.count("*").alias("n"), F.sum((F.col("k") == F.col("k2")).cast("long")).alias("same"))


def _csv(s, d):
    from .sources import build, io

    folder = f"{shared_dir(s)}/slimgraph/csv-{uuid.uuid4().hex}"
    g = build.sup(s, d)
    g.edges.select("src", "dst", "elabel").write.option("header", True).csv(f"{folder}/e")
    g.vertices.select("vid", "label").write.option("header", True).csv(f"{folder}/v")
    return io.read_edge_csv(s, f"{folder}/e", f"{folder}/v").stats()


def _jsonl(s, d):
    from .sources import build, io

    folder = f"{shared_dir(s)}/slimgraph/json-{uuid.uuid4().hex}"
    io.write_graph_json(build.conv(s, d), folder)
    return io.read_graph_json(s, folder).stats()


def _text(s, d):
    from .sources import build, io

    folder = f"{shared_dir(s)}/slimgraph/text-{uuid.uuid4().hex}"
    g = build.conv(s, d)
    v = g.vertices.groupBy("gid").agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws(" ", F.lit("v"), "vid", "label"))), "\n").alias("v"))
    e = g.edges.groupBy("gid").agg(F.array_join(F.array_sort(F.collect_list(F.concat_ws(" ", F.lit("e"), "src", "dst"))), "\n").alias("e"))
    v.join(e, "gid", "left").select(F.concat_ws("\n", F.concat(F.lit("t # "), "gid"), "v", "e").alias("value")).write.text(folder)
    return io.read_graph_text(s, folder).stats()


def _random(s, d):
    """A random graph over the customers: its size is theirs, and its edges meet them by key for their segments."""
    from .sources import io

    io.register_sources(s)
    c = table(s, d, "customer").select("c_custkey", "c_mktsegment")
    n = (c.agg(F.max("c_custkey")).head()[0] or 0) + 1
    e = s.read.format("randomgraph").option("n", n).option("degree", 3).load()
    ends = e.join(c.select(F.col("c_custkey").alias("src"), F.col("c_mktsegment").alias("a")), "src").join(c.select(F.col("c_custkey").alias("dst"), F.col("c_mktsegment").alias("b")), "dst")
    return ends.agg(F.count("*").alias("edges"), F.count_distinct("src", "dst").alias("distinct_edges"), F.sum((F.col("src") >= F.col("dst")).cast("long")).alias("loops"), F.sum((F.col("a") == F.col("b")).cast("long")).alias("same_segment"))


def _windows(s, d):
    """Distinct patterns of four turns in a row: a chain by role, closed to a cycle where the ends' roles differ. A view, slim_windows (code)."""
    from .functions import udf

    udf.register_functions(s)
    w = W.partitionBy("conv_id").orderBy("turn")
    four = table(s, d, "conversations").select(*(F.lead("role", k).over(w).alias(f"r{k}") for k in range(4))).where("r3 is not null").distinct()
    four.select(F.concat(F.concat_ws(" ", "r0", "r1", "r2", "r3"), F.when(F.col("r0") != F.col("r3"), "|0-1 0-3 1-2 2-3").otherwise("|0-1 1-2 2-3")).alias("code")).createOrReplaceTempView("slim_windows")


_WINDOWS_SQL = """w as (select distinct r0, r1, r2, r3 from (select lead(role, 0) over t as r0, lead(role, 1) over t as r1, lead(role, 2) over t as r2, lead(role, 3) over t as r3 from conversations window t as (partition by conv_id order by turn)) where r3 is not null),
    c as (select *, r0 <> r3 as closed, concat_ws(' ', r0, r1, r2, r3) || case when r0 <> r3 then '|0-1 0-3 1-2 2-3' else '|0-1 1-2 2-3' end as code from w)"""
#: A cycle loses one edge and is a path in four ways, up to direction and equal labels; a chain loses one of its two ends.
_DELETIONS_SQL = f"""with {_WINDOWS_SQL}, p as (select code, unnest(case when closed then [[r0, r1, r2, r3], [r1, r2, r3, r0], [r2, r3, r0, r1], [r3, r0, r1, r2]] else [[r0, r1, r2], [r1, r2, r3]] end) as x from c)
    select code, count(distinct least(x, list_reverse(x))) as deletions from p group by 1"""
_PATHS_SQL = f"with {_WINDOWS_SQL} select code, unnest(case when closed then ['0 1 2', '0 3 2', '1 0 3', '1 2 3'] else ['0 1 2', '1 2 3'] end) as vids from c"


def _udfs(s, d):
    _windows(s, d)
    return s.sql("select code, slim_canonical_code(code) as canon, slim_diameter(code) as diameter, slim_is_pattern(code, 2, 1) as target, array_join(slim_levels(code), ' ') as levels from slim_windows")


def _deletions(s, d):
    _windows(s, d)
    return s.sql("select w.code, count(*) as deletions from slim_windows w, lateral slim_one_edge_deletions(w.code) group by w.code")


def _all_paths(s, d):
    _windows(s, d)
    return s.sql("select w.code, p.vids from slim_windows w, lateral slim_all_paths(w.code, 2) p")


def _grid(s, d):
    """Every length with every width, both by line numbers."""
    n = table(s, d, "lineitem").select(F.col("l_linenumber").cast("long").alias("n"))
    return n.where("n between 2 and 4").distinct().select(F.col("n").alias("l")).crossJoin(n.where("n <= 3").distinct().select((F.col("n") - 1).alias("delta")))


def _stream_rows(build, mode="append"):
    return lambda s, d: timeline.drained(build(timeline.read_events(s, d)), mode)


def _followed(s, d):
    e = lambda kind: timeline.read_events(s, d).where(f"event_type = '{kind}'")
    return timeline.drained(timeline.followed(e("click"), e("purchase")))


def _labels(s, d):
    names = table(s, d, "events").select("event_type").distinct()
    codes = names.select("event_type", F.row_number().over(W.orderBy("event_type")).cast("long").alias("code"))
    return timeline.drained(timeline.with_labels(timeline.read_events(s, d), codes).groupBy("code").agg(F.count("*").alias("n")), "complete")


def _state(s, d):
    return timeline.drained(timeline.per_user(timeline.read_events(s, d)), "update")


def _foreach(s, d):
    folder = f"{shared_dir(s)}/slimgraph/refresh-{uuid.uuid4().hex}"
    timeline.refresh_edges(timeline.read_events(s, d), lambda df, n: df.write.mode("append").parquet(f"{folder}/out"), f"{folder}/done").awaitTermination()
    return s.read.parquet(f"{folder}/out").groupBy("label").agg(F.count("*").alias("n"))


_SAMPLE = "select conv_id, turn, role, length(text) as n from conversations"

#: name -> (Spark query, DuckDB statement or None)
OPERATORS = {
    # sources and predicates
    "op_scan_pushdown": (lambda s, d: table(s, d, "lineitem").where("l_quantity >= 49 and l_returnflag = 'R'").select("l_suppkey", "l_partkey"), "select l_suppkey, l_partkey from lineitem where l_quantity >= 49 and l_returnflag = 'R'"),
    "op_read_csv": (_csv, None), "op_read_json": (_jsonl, None), "op_read_graph_text": (_text, None), "op_random_source": (_random, None),
    "op_label_dictionary": (lambda s, d: __import__("slimgraph.sources.build", fromlist=["conv"]).conv(s, d).encoded()[1], "select label, row_number() over (order by label) as code from (select distinct role as label from conversations union select case when length(text) < 50 then 'len1' when length(text) < 200 then 'len2' else 'len3' end from conversations)"),
    "op_having": (lambda s, d: table(s, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns")).where("turns >= 6"), "select conv_id, count(*) as turns from conversations group by 1 having count(*) >= 6"),
    "op_between": (lambda s, d: table(s, d, "orders").where(F.year("o_orderdate").between(1996, 1997)).groupBy("o_orderstatus").agg(F.count("*").alias("n")), "select o_orderstatus, count(*) as n from orders where year(o_orderdate) between 1996 and 1997 group by 1"),
    "op_semi_chain": (lambda s, d: table(s, d, "customer").join(table(s, d, "nation").join(table(s, d, "region").where("r_name = 'ASIA'"), F.col("n_regionkey") == F.col("r_regionkey"), "left_semi"), F.col("c_nationkey") == F.col("n_nationkey"), "left_semi").select("c_custkey"), "select c_custkey from customer where c_nationkey in (select n_nationkey from nation where n_regionkey in (select r_regionkey from region where r_name = 'ASIA'))"),
    "op_degree_cap": (lambda s, d: __import__("slimgraph.sources.build", fromlist=["sup"]).sup(s, d).capped(10)[1].select("vid", "degree"), f"select vid, count(*) as degree from (select distinct l_suppkey, l_partkey from lineitem where l_quantity >= 49 and l_returnflag = 'R'), lateral (select unnest([l_suppkey, l_partkey + 1000000]) as vid) group by 1 having count(*) > 10"),
    # joins
    "op_join_broadcast": (lambda s, d: table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")), "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1"),
    "op_join_shuffle_hash": (lambda s, d: table(s, d, "lineitem").hint("shuffle_hash").join(table(s, d, "orders").hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n")), "select o_orderpriority, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by 1"),
    "op_join_merge": (lambda s, d: table(s, d, "lineitem").hint("merge").join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(F.count("*").alias("n")), "select p_type, count(*) as n from lineitem join part on l_partkey = p_partkey group by 1"),
    "op_join_anti": (lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"), "select c_custkey from customer where c_custkey not in (select o_custkey from orders)"),
    "op_join_full": (lambda s, d: table(s, d, "labels").join(table(s, d, "documents").where("lang = 'en'").select("doc_id", "lang"), "doc_id", "full_outer").groupBy("lang", "quality").agg(F.count("*").alias("n")), "select lang, quality, count(*) as n from labels full outer join (select doc_id, lang from documents where lang = 'en') using (doc_id) group by 1, 2"),
    "op_join_theta": (lambda s, d: table(s, d, "nation").alias("a").join(table(s, d, "nation").alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_name < b.n_name")).groupBy("a.n_regionkey").agg(F.count("*").alias("pairs")), "select a.n_regionkey, count(*) as pairs from nation a join nation b on a.n_regionkey = b.n_regionkey and a.n_name < b.n_name group by 1"),
    "op_join_range": (lambda s, d: table(s, d, "part").join(F.broadcast(s.createDataFrame([("s", 1, 10), ("m", 8, 30), ("l", 31, 50)], "name string, lo int, hi int")), F.col("p_size").between(F.col("lo"), F.col("hi"))).groupBy("name").agg(F.count("*").alias("n")), "select name, count(*) as n from part join (values ('s', 1, 10), ('m', 8, 30), ('l', 31, 50)) as r(name, lo, hi) on p_size between lo and hi group by 1"),
    "op_join_asof": (_asof, """select k, count(before) as matched, count(*) as orders from (select o_custkey as k, (select event_id from events where user_id = o_custkey and dayofyear(ts) <= dayofyear(o_orderdate) order by dayofyear(ts) desc, event_id desc limit 1) as before from orders) group by 1"""),
    "op_join_interval": (_interval, "select c.user_id, count(*) as pairs from events c join events p on c.user_id = p.user_id and c.event_type = 'click' and p.event_type = 'purchase' and p.ts >= c.ts and p.ts <= c.ts + interval 1 hour group by 1"),
    "op_join_lateral": (lambda s, d: table(s, d, "conversations").select("conv_id", F.posexplode(F.split("role", "")).alias("pos", "c")).where("c <> ''").groupBy("c").agg(F.count("*").alias("n")), "select c, count(*) as n from (select unnest(string_split(role, '')) as c from conversations) where c <> '' group by 1"),
    "op_join_cross_grid": (_grid, "select l, delta from (select distinct l_linenumber::bigint as l from lineitem where l_linenumber between 2 and 4), (select distinct l_linenumber::bigint - 1 as delta from lineitem where l_linenumber <= 3)"),
    "op_join_salted": (_salted, "select c_mktsegment, count(*) as n, round(sum(value), 4) as total from events join customer on c_custkey = user_id group by 1"),
    # aggregates
    "op_agg_hash": (lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi")), "select l_returnflag, l_linestatus, count(*) as n, min(l_quantity) as lo, max(l_quantity) as hi from lineitem group by 1, 2"),
    "op_agg_min_by": (lambda s, d: table(s, d, "events").groupBy("user_id").agg(F.min_by("event_type", F.struct("ts", "event_id")).alias("first_type")), "select user_id, arg_min(event_type, struct_pack(t := ts, e := event_id)) as first_type from events group by 1"),
    "op_agg_distinct": (lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts")), "select l_returnflag, count(distinct l_partkey) as parts from lineitem group by 1"),
    "op_agg_approx_distinct": (lambda s, d: table(s, d, "lineitem").agg((F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.count_distinct("l_partkey") - 1) < 0.1).alias("close")), "select true as close"),
    "op_agg_hll_sketch": (lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("k")).agg((F.hll_sketch_estimate(F.hll_union_agg("k")) > 0).alias("positive")), "select true as positive"),
    "op_agg_rollup": (lambda s, d: table(s, d, "part").rollup("p_type", "p_brand").agg(F.count("*").alias("n")), "select p_type, p_brand, count(*) as n from part group by rollup (p_type, p_brand)"),
    "op_agg_cube": (lambda s, d: table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "select o_orderstatus, o_orderpriority, count(*) as n from orders group by cube (o_orderstatus, o_orderpriority)"),
    "op_agg_grouping_sets": (lambda s, d: table(s, d, "orders").groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority))"),
    "op_agg_collect": (lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names")), "select n_regionkey, array_to_string(list_sort(list_distinct(list(n_name))), ',') as names from nation group by 1"),
    "op_agg_pivot": (lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0), "select o_orderpriority, count(*) filter (where o_orderstatus = 'F') as F, count(*) filter (where o_orderstatus = 'O') as O, count(*) filter (where o_orderstatus = 'P') as P from orders group by 1"),
    "op_unpivot": (lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.min("n_nationkey").alias("lo"), F.max("n_nationkey").alias("hi")).unpivot("n_regionkey", ["lo", "hi"], "what", "key"), "select n_regionkey, unnest(['lo', 'hi']) as what, unnest([min(n_nationkey), max(n_nationkey)]) as key from nation group by 1"),
    "op_agg_regression": (lambda s, d: table(s, d, "lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 2).alias("slope"), F.round(F.regr_r2("l_extendedprice", "l_quantity"), 4).alias("r2")), "select round(regr_slope(l_extendedprice, l_quantity), 2) as slope, round(regr_r2(l_extendedprice, l_quantity), 4) as r2 from lineitem"),
    "op_agg_percentile": (lambda s, d: table(s, d, "part").agg(F.percentile("p_size", 0.5).alias("median")), "select quantile_cont(p_size, 0.5) as median from part"),
    "op_agg_bitmap": (lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("n_nationkey").cast("long")))).alias("n")), "select n_regionkey, count(distinct n_nationkey) as n from nation group by 1"),
    # windows
    "op_window_rank": (lambda s, d: table(s, d, "part").select("p_partkey", F.rank().over(W.partitionBy("p_brand").orderBy("p_size")).alias("r"), F.dense_rank().over(W.partitionBy("p_brand").orderBy("p_size")).alias("dr"), F.ntile(4).over(W.partitionBy("p_brand").orderBy("p_size", "p_partkey")).alias("q")), "select p_partkey, rank() over w as r, dense_rank() over w as dr, ntile(4) over (partition by p_brand order by p_size, p_partkey) as q from part window w as (partition by p_brand order by p_size)"),
    "op_window_lag_lead": (lambda s, d: table(s, d, "conversations").select("conv_id", "turn", F.lag("role").over(W.partitionBy("conv_id").orderBy("turn")).alias("before"), F.lead("role").over(W.partitionBy("conv_id").orderBy("turn")).alias("after")), "select conv_id, turn, lag(role) over w as before, lead(role) over w as after from conversations window w as (partition by conv_id order by turn)"),
    "op_window_running": (lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.currentRow)).alias("so_far")), "select event_id, count(*) over (partition by user_id order by ts, event_id rows unbounded preceding) as so_far from events"),
    "op_window_rows_frame": (lambda s, d: table(s, d, "events").select("event_id", F.min("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)).alias("low")), "select event_id, min(event_id) over (partition by user_id order by ts, event_id rows between 2 preceding and current row) as low from events"),
    "op_window_range_frame": (lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)).alias("day")), "select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 86400000000 preceding and current row) as day from events"),
    "op_window_gap_sessions": (_gaps, "select user_id, sum(new)::bigint + 1 as runs from (select user_id, case when ts - lag(ts) over (partition by user_id order by ts, event_id) > interval 1 day then 1 else 0 end as new from events) group by 1"),
    "op_top_k": (lambda s, d: table(s, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(10).select("p_partkey"), "select p_partkey from part order by p_retailprice desc, p_partkey limit 10"),
    "op_top_k_per_group": (lambda s, d: table(s, d, "part").withColumn("n", F.row_number().over(W.partitionBy("p_type").orderBy(F.desc("p_size"), "p_partkey"))).where("n <= 2").select("p_type", "p_partkey", "n"), "select p_type, p_partkey, n from (select *, row_number() over (partition by p_type order by p_size desc, p_partkey) as n from part) where n <= 2"),
    # sets
    "op_union_by_name": (lambda s, d: table(s, d, "customer").select(F.col("c_nationkey").alias("k")).unionByName(table(s, d, "supplier").select(F.col("s_nationkey").alias("k"))).groupBy("k").agg(F.count("*").alias("n")), "select k, count(*) as n from (select c_nationkey as k from customer union all select s_nationkey from supplier) group by 1"),
    "op_intersect": (lambda s, d: table(s, d, "customer").select("c_nationkey").intersect(table(s, d, "supplier").select("s_nationkey")), "select c_nationkey from customer intersect select s_nationkey from supplier"),
    "op_except_all": (lambda s, d: table(s, d, "customer").select("c_nationkey").exceptAll(table(s, d, "supplier").select("s_nationkey")).groupBy("c_nationkey").agg(F.count("*").alias("n")), "select c_nationkey, count(*) as n from (select c_nationkey from customer except all select s_nationkey from supplier) group by 1"),
    "op_distinct": (lambda s, d: table(s, d, "lineitem").select("l_returnflag", "l_linestatus").dropDuplicates(), "select distinct l_returnflag, l_linestatus from lineitem"),
    # functions
    "op_fn_array": (lambda s, d: table(s, d, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list("turn")).alias("a")).select("conv_id", F.array_join(F.slice(F.reverse("a"), 1, 2), " ").alias("last_two"), F.size(F.filter("a", lambda x: x % 2 == 0)).alias("even"), F.aggregate("a", F.lit(0).cast("long"), lambda x, y: x + y).alias("total"), F.array_contains("a", 3).alias("has3")), "select conv_id, array_to_string(list_reverse(a)[1:2], ' ') as last_two, len(list_filter(a, lambda x: x % 2 = 0)) as even, list_sum(a)::bigint as total, list_contains(a, 3) as has3 from (select conv_id, list_sort(list(turn)) as a from conversations group by 1)"),
    "op_fn_map": (lambda s, d: table(s, d, "conversations").groupBy("conv_id", "role").agg(F.count("*").alias("n")).groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("role", "n"))).alias("m")).select("conv_id", F.coalesce(F.col("m")["user"], F.lit(0)).alias("user"), F.array_join(F.array_sort(F.map_keys("m")), " ").alias("roles")), "select conv_id, count(*) filter (where role = 'user') as user, array_to_string(list_sort(list_distinct(list(role))), ' ') as roles from conversations group by 1"),
    "op_fn_struct_order": (lambda s, d: table(s, d, "part").groupBy("p_type").agg(F.max(F.struct("p_size", "p_partkey")).alias("m")).select("p_type", "m.p_size", "m.p_partkey"), "select p_type, m.s as p_size, m.k as p_partkey from (select p_type, max(struct_pack(s := p_size, k := p_partkey)) as m from part group by 1)"),
    "op_fn_json": (_json, "select (props ->> '$.k')::bigint % 10 as digit, count(*) as n, count(*) as same from events group by 1"),
    "op_fn_string": (lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]+)", 1).alias("host"), F.upper(F.substring("url", 1, 5)).alias("scheme"), F.length(F.translate("url", "/", "")).alias("n")), "select page_id, regexp_extract(url, '://([^/?#]+)', 1) as host, upper(substring(url, 1, 5)) as scheme, length(translate(url, '/', '')) as n from pages"),
    "op_fn_date": (lambda s, d: table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff(F.add_months("o_orderdate", 1), "o_orderdate").alias("days"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("start")), "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, date_diff('day', o_orderdate::date, (o_orderdate::date + interval 1 month)::date) as days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as start from orders"),
    "op_fn_math": (lambda s, d: table(s, d, "part").select("p_partkey", F.floor(F.log2("p_size")).cast("int").alias("k"), F.pmod(F.lit(0) - F.col("p_size"), F.lit(7)).alias("r"), F.greatest("p_size", F.lit(25)).alias("g")), "select p_partkey, floor(log2(p_size))::int as k, ((-p_size % 7) + 7) % 7 as r, greatest(p_size, 25) as g from part"),
    "op_fn_hash": (lambda s, d: table(s, d, "nation").select("n_nationkey", F.md5("n_name").alias("m"), F.sha2("n_name", 256).alias("s")), "select n_nationkey, md5(n_name) as m, sha256(n_name) as s from nation"),
    "op_fn_conditional": (lambda s, d: table(s, d, "part").select("p_partkey", F.when(F.col("p_size") > 40, "big").when(F.col("p_size") > 10, "mid").otherwise("small").alias("c"), F.nullif("p_size", F.lit(50)).alias("n"), F.coalesce(F.nullif("p_size", F.lit(50)), F.lit(-1)).alias("d")), "select p_partkey, case when p_size > 40 then 'big' when p_size > 10 then 'mid' else 'small' end as c, nullif(p_size, 50) as n, coalesce(nullif(p_size, 50), -1) as d from part"),
    "op_udf_surface": (_udfs, None), "op_udtf_deletions": (_deletions, _DELETIONS_SQL), "op_udtf_paths": (_all_paths, _PATHS_SQL),
    # streams
    "stream_timeline_replay": (_stream_rows(lambda e: timeline.twig_edges(timeline.windowed_counts(e, "7 days")), "complete"), "select user_id as gid, time_bucket(interval 7 days, ts, timestamp '1970-01-01') as start, event_type || case when count(*) <= 2 then '1' when count(*) <= 4 then '2' else '3' end as label from events group by user_id, 2, event_type"),
    "stream_sliding": (_stream_rows(lambda e: timeline.windowed_counts(e, "7 days", "1 day"), "complete"), "select user_id, start, event_type, count(*) as n from (select *, date_trunc('day', ts) - to_days(unnest(range(0, 7))::int) as start from events) group by all"),
    "stream_session": (_stream_rows(timeline.sessions, "complete"), """select user_id, min(ts) as start, max(ts) + interval 1 day as end, count(*) as n from (select user_id, ts, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) as run from
        (select user_id, ts, event_id, case when ts - lag(ts) over (partition by user_id order by ts, event_id) >= interval 1 day then 1 else 0 end as new from events)) group by user_id, run"""),
    "stream_dedup": (_stream_rows(lambda e: timeline.without_duplicates(e).select("event_id")), "select distinct event_id from events"),
    "stream_late": (lambda s, d: timeline.late_rows(table(s, d, "events")), "select sum((ts < m - interval 1 day)::bigint)::bigint as late, count(*) as rows from events, (select max(ts) as m from events)"),
    "stream_static_join": (_labels, "select code, count(*) as n from events join (select event_type, row_number() over (order by event_type) as code from (select distinct event_type from events)) using (event_type) group by 1"),
    "stream_stream_join": (_followed, "select c.user_id as gid, c.event_id as src, p.event_id as dst from events c join events p on c.user_id = p.user_id and c.event_type = 'click' and p.event_type = 'purchase' and p.ts >= c.ts and p.ts <= c.ts + interval 1 hour"),
    "stream_state": (_state, "select user_id, max(date_diff('day', timestamp '2024-01-01', ts) // 7) as newest, count(*) as events from events group by 1"),
    "stream_foreach_batch": (_foreach, "select label, count(*) as n from (select event_type || case when count(*) <= 2 then '1' when count(*) <= 4 then '2' else '3' end as label from events group by user_id, time_bucket(interval 7 days, ts, timestamp '1970-01-01'), event_type) group by 1"),
}


def queries():
    return {k: v[0] for k, v in OPERATORS.items()}


def oracle_sql():
    return {k: v[1] for k, v in OPERATORS.items() if v[1]}
