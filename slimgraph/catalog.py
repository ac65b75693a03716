"""All registered queries of the graph engine, and their DuckDB statements where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import catalog_operators, catalog_sql, catalog_workloads
from .functions.paths import code_text, is_oriented, is_palindrome, path_key
from .model.graph import LabeledGraph
from .model.pattern import Pattern, pattern_code
from .operators import baselines, distance, measures
from .operators.counted import PathCounts
from .operators.grow import closed, maximal, parse_code
from .operators.paths import PathTables, edge_paths, lengths_of, mine_backbones, summary, with_support
from .operators.support import path_support
from .plans import framework
from .plans.index import BackboneIndex
from .plans.mine import mine
from .plans.request import Limits, MiningRequest, Support
from .plans.runtime import materialise, shared_dir
from .sources.build import FIXTURES, conv, table

Query = Callable[[SparkSession, str], DataFrame]

GRAPHS = ("rnd", "knn", "sup", "conv", "week", "day", "career", "geo")
KINDS = {"embeddings": Support.EMBEDDINGS, "transactions": Support.TRANSACTIONS, "min_image": Support.MIN_IMAGE}
#: Greatest exact length per graph with a query.
LENGTHS = {"knn": 6, "sup": 5, "conv": 7, "week": 5, "rnd": 4}


def graph(name: str, spark: SparkSession, sf_dir: str) -> LabeledGraph:
    if name == "talks":
        # The conversations as trees however long they are; the statements of "conv" hold up to 100 turns.
        return conv(spark, sf_dir, apart=True)
    return FIXTURES[name].build(spark, sf_dir)


def _edges(name: str) -> Query:
    def run(spark, sf_dir):
        a = graph(name, spark, sf_dir).arcs().where("src < dst")
        return a.select("gid", "src", "dst", F.col("slabel").alias("src_label"), F.col("dlabel").alias("dst_label"))

    return run


def _freq(name: str, kind: str) -> Query:
    def run(spark, sf_dir):
        s = path_support(edge_paths(graph(name, spark, sf_dir)), KINDS[kind]).where("support >= 2")
        return s.select(code_text().alias("code"), "support")

    return run


def tables(name: str, spark: SparkSession, sf_dir: str, sigma: int = 2, support: Support = Support.EMBEDDINGS, prune: bool = False) -> PathTables:
    return PathTables(graph(name, spark, sf_dir), sigma, support, prune)


def _backbones(name: str, length: int) -> Query:
    if name == "knn":
        return _variant("merge", length)
    return lambda spark, sf_dir: summary(tables(name, spark, sf_dir).of(length))


def _family(request: MiningRequest, name: str = "conv") -> Query:
    def run(spark, sf_dir):
        found = mine_backbones(graph(name, spark, sf_dir), request)
        return found.select("len", "code", "support").distinct()

    return run


def _published_prune(spark, sf_dir):
    t = tables("rnd", spark, sf_dir, 2, Support.EMBEDDINGS, True)
    return with_support(t.of(2), Support.EMBEDDINGS, 2).select(code_text().alias("code"), "support").distinct()


def _orientation(spark, sf_dir):
    p = tables("conv", spark, sf_dir).of(3)
    return p.select("gid", F.array_join("vids", " ").alias("vids"), code_text().alias("labels"), is_oriented().alias("oriented"), is_palindrome().alias("palindrome"))


def _total_order(spark, sf_dir):
    """Each conversation's smallest path of three edges."""
    p = tables("conv", spark, sf_dir).of(3)
    best = p.groupBy("gid").agg(F.min(path_key()).alias("k"))
    return best.select("gid", F.array_join("k.lcodes", " ").alias("labels"), F.array_join("k.vids", " ").alias("vids"))


def _palindromes(spark, sf_dir):
    return tables("week", spark, sf_dir).of(4).where(is_palindrome()).groupBy(code_text().alias("code")).agg(F.count("*").alias("embeddings"))


def _caterpillars(patterns: DataFrame) -> DataFrame:
    """(code, support) of trees of a backbone and leaves: labels | position:label of each leaf."""

    def run(batches):
        import pandas as pd

        for batch in batches:
            rows = []
            for text, length, n in zip(batch["pattern"], batch["l"], batch["support"], strict=True):
                p = parse_code(text)
                own = [str(x) for x in p.vlabels[: length + 1]]
                leaves = [(a, str(p.vlabels[b])) for a, b, _ in p.edges if b > length]
                ways = [(own, leaves)] + [(own[::-1], [(length - a, x) for a, x in leaves])] * (own == own[::-1])
                rows.append((min(" ".join(o) + "|" + " ".join(sorted(f"{a:02d}:{x}" for a, x in w)) for o, w in ways), n))
            yield pd.DataFrame(rows, columns=["code", "support"])

    return patterns.mapInPandas(run, "code string, support long")


def _grow(name: str, length: int, delta: int | None, sigma: int, support: Support = Support.TRANSACTIONS, twigs: int | None = None, mode: str = "complete", engine: str = "auto", emit: str = "all"):
    def run(spark, sf_dir):
        limits = Limits(max_edges=length + twigs) if twigs is not None else Limits()
        return mine(graph(name, spark, sf_dir), MiningRequest(length=length, delta=delta, sigma=sigma, support=support, mode=mode, engine=engine, emit=emit, limits=limits))

    return run


def _patterns(run) -> Query:
    return lambda spark, sf_dir: run(spark, sf_dir).patterns.select("code", "l", "n_v", "n_e", "support", "backbone")


#: Twig queries: graph, length, and the share of graphs that is the threshold where sigma 2 has too many answers.
TWIGS = {"grow_l4_d1_conv": ("conv", 4, 2), "grow_l3_d1_conv": ("conv", 3, 2), "grow_l4_d1_week": ("week", 4, 30), "grow_l3_d1_geo": ("geo", 3, 2)}


def _mode_difference(spark, sf_dir):
    g = graph("knn", spark, sf_dir)
    out = None
    for length in (2, 3):
        runs = [mine(g, MiningRequest(length=length, delta=1, sigma=2, support=Support.MIN_IMAGE, mode=m, limits=Limits(max_edges=length + 3))).patterns for m in ("published", "complete")]
        row = measures.compare_modes(*runs).withColumn("l", F.lit(length))
        out = row if out is None else out.unionByName(row)
    return out


def _cycles(spark, sf_dir):
    """The four- and five-cycle, which no single edge extension of a smaller target reaches."""
    out = None
    for n in (4, 5):
        g = LabeledGraph.from_rows(spark, [(0, i, "a") for i in range(n)], [(0, i, (i + 1) % n) for i in range(n)])
        runs = [mine(g, MiningRequest(length=2, delta=1, sigma=1, mode=m)).patterns for m in ("published", "complete")]
        row = measures.compare_modes(*runs).withColumn("cycle", F.lit(n))
        out = row if out is None else out.unionByName(row)
    return out


_CYCLES_SQL = "select 1 as published, 2 as complete, 1 as missed, 0 as false_accepts, 4 as cycle union all select 1, 2, 1, 0, 5"


def _index(spark, sf_dir, name: str = "sup") -> BackboneIndex:
    import uuid

    return BackboneIndex.build(graph(name, spark, sf_dir), [2, 3, 4], 5, Support.MIN_IMAGE, f"{shared_dir(spark)}/slimgraph/index-{uuid.uuid4().hex}")


def _index_manifest(spark, sf_dir):
    return _index(spark, sf_dir).manifest().select("len", "sigma", "support", "backbones", "embeddings")


def _index_range(spark, sf_dir):
    requests = spark.createDataFrame([("short", 2, 3), ("long", 3, 4)], "request string, l1 int, l2 int")
    served = _index(spark, sf_dir).serve_table(requests)
    return served.groupBy("request", "len", code_text().alias("code")).agg(F.count("*").alias("embeddings"))


def _index_sql(manifest: bool) -> str:
    parts = [f"select {n} as len, * from ({catalog_sql.summary('sup', n)}) where min_image >= 5" for n in (2, 3, 4)]
    every = " union all ".join(parts)
    if manifest:
        return f"select n.len, 5 as sigma, 'min_image' as support, count(code) as backbones, coalesce(sum(embeddings), 0)::bigint as embeddings from (values (2), (3), (4)) as n(len) left join ({every}) e on e.len = n.len group by 1"
    return f"select request, len, code, embeddings from ({every}) join (values ('short', 2, 3), ('long', 3, 4)) as r(request, l1, l2) on len between l1 and l2"


def order_universe(spark, sf_dir, most: int) -> dict[str, Pattern]:
    """Connected patterns of 2 to `most` vertices, by code, that lie in the graphs of orders: lines are vertices, lines of different suppliers have an edge.

    An order's graph is known by its numbers of lines a supplier; Spark finds the distinct ones. Smaller patterns come by leaving out lines, then edges."""
    lines = table(spark, sf_dir, "lineitem").groupBy("l_orderkey", "l_suppkey").agg(F.count("*").alias("n"))
    kinds = lines.groupBy("l_orderkey").agg(F.sort_array(F.collect_list("n")).alias("parts")).select("parts").distinct()
    todo, parts, out = {tuple(r["parts"]) for r in kinds.toLocalIterator()}, set(), {}
    while todo:
        small = {x for x in todo if sum(x) <= most and len(x) > 1}
        cut = {tuple(sorted(n - (i == k) for k, n in enumerate(x) if n > (i == k))) for x in todo if sum(x) > most for i in range(len(x))}
        parts, todo = parts | small, cut
    front = {}
    for x in parts:
        own = [i for i, n in enumerate(x) for _ in range(n)]
        p = Pattern.of(["a"] * len(own), [(a, b) for b in range(len(own)) for a in range(b) if own[a] != own[b]])
        front[pattern_code(p)] = p
    while front:
        out |= front
        front = {c: q for p in front.values() for q in p.deletions() if (c := pattern_code(q)) not in out}
    return out


def _framework_table(spark, sf_dir):
    """Small-universe facts of (l, delta): targets, continuity violations, what the published rules find and accept wrongly."""
    universe, rows = order_universe(spark, sf_dir, 6), []
    for length, delta in ((1, 1), (2, 1), (2, 2), (3, 1), (3, 2), (4, 1), (4, 2), (5, 1)):
        c = framework.LongSkinny(length, delta)
        good = {k for k, p in universe.items() if c.holds(p)}
        found = set(framework.published_growth(length, delta))
        rows.append((length, delta, len(good), len(framework.continuity_violations(c, universe)), len(found & good), len(found - good)))
    return spark.createDataFrame(rows, "l int, delta int, targets long, violations long, published_finds long, published_false long")


#: Known results of the small-universe enumeration.
_FRAMEWORK_SQL = """select * from (values (1, 1, 5, 4, 1, 0), (2, 1, 78, 7, 47, 0), (2, 2, 78, 7, 50, 3), (3, 1, 48, 2, 44, 0), (3, 2, 49, 2, 45, 0),
    (4, 1, 9, 0, 9, 0), (4, 2, 9, 0, 9, 0), (5, 1, 1, 0, 1, 0)) as t(l, delta, targets, violations, published_finds, published_false)"""


def _constraints(spark, sf_dir):
    universe = order_universe(spark, sf_dir, 5)
    named = {"max_degree_2": framework.MaxDegree(2), "regular": framework.RegularDegree(), "long_skinny_2_1": framework.LongSkinny(2, 1), "both": framework.And(framework.LongSkinny(2, 1), framework.MaxDegree(3))}
    rows = [(k, sum(c.holds(p) for p in universe.values()), framework.is_reducible(c, universe)[0], len(framework.continuity_violations(c, universe))) for k, c in named.items()]
    return spark.createDataFrame(rows, "name string, satisfying long, reducible boolean, violations long")


def _variant(plan: str, length: int) -> Query:
    return lambda spark, sf_dir: PathCounts(graph("knn", spark, sf_dir)).of(length, plan)


def _merge_roles(spark, sf_dir):
    """Results by which of the two merged paths, as stored, is the prefix."""
    from .operators.paths import merge_overlap

    base = tables("conv", spark, sf_dir).of(2)
    out = None
    for role in ("head", "tail", "both"):
        n = merge_overlap(base, 3, 1, Support.EMBEDDINGS, False, role).agg(F.count("*").alias("paths")).withColumn("role", F.lit(role))
        out = n if out is None else out.unionByName(n)
    return out


def _disjoint(spark, sf_dir):
    p = tables("knn", spark, sf_dir).of(2)
    return path_support(p, Support.DISJOINT_GREEDY).select(code_text().alias("code"), "support")


def _summary_candidates(spark, sf_dir):
    return baselines.label_summary(graph("knn", spark, sf_dir))


def _summary_sql() -> str:
    return f"with {catalog_sql.graph_ctes('knn')} select least(sl, dl) as la, greatest(sl, dl) as lb, count(*) as weight from arcs where src < dst group by 1, 2"


def _find_embeddings(spark, sf_dir):
    p = parse_code("assistant user user len2|0-1 0-2 0-3")
    return baselines.find_embeddings(graph("conv", spark, sf_dir), p).groupBy("gid").agg(F.count("*").alias("embeddings"))


def _find_sql() -> str:
    return f"""with {catalog_sql.graph_ctes('conv')} select a.gid, count(*) as embeddings from arcs a join arcs b on a.gid = b.gid and a.src = b.src and a.dst < b.dst and a.sl = 'assistant' and a.dl = 'user' and b.dl = 'user'
        join arcs c on c.gid = a.gid and c.src = a.src and c.dl = 'len2' group by 1"""


def _longest(spark, sf_dir):
    t = tables("conv", spark, sf_dir, 2, Support.TRANSACTIONS, True)
    n = lengths_of(t, MiningRequest(longest=True, support=Support.TRANSACTIONS))
    return with_support(t.of(n[0]), Support.TRANSACTIONS, 2).select(F.lit(n[0]).alias("len"), code_text().alias("code"), "support").distinct()


def _largest_by_delta(spark, sf_dir):
    out, t = None, tables("talks", spark, sf_dir, 2, Support.TRANSACTIONS, True)
    for delta in (0, 1, 2):
        r = mine(t.graph, MiningRequest(length=4, delta=delta, support=Support.TRANSACTIONS), t)
        row = measures.largest(r.patterns).withColumn("delta", F.lit(delta))
        out = row if out is None else out.unionByName(row)
    return out


def _stage_counts(spark, sf_dir):
    out, t = None, tables("talks", spark, sf_dir, 2, Support.TRANSACTIONS, True)
    for n in (2, 3, 4, 5):
        request = MiningRequest(length=n, delta=1, support=Support.TRANSACTIONS)
        row = measures.stage_counts(mine_backbones(t.graph, request, tables=t), mine(t.graph, request, t).patterns)
        out = row if out is None else out.unionByName(row)
    return out


def _linearity(spark, sf_dir):
    rows, t = [], tables("talks", spark, sf_dir, 2, Support.TRANSACTIONS, True)
    for n in (2, 3, 4, 5, 6):
        r = mine(t.graph, MiningRequest(length=n, delta=1, support=Support.TRANSACTIONS), t)
        rows.append((r.patterns.count(), r.metrics.seconds("growth")))
    return measures.linearity(spark.createDataFrame(rows, "patterns long, seconds double")).select("n", F.round("slope", 6).alias("slope"), F.round("r2", 4).alias("r2"))


def queries() -> dict[str, Query]:
    q: dict[str, Query] = {f"graph_{n}_edges": _edges(n) for n in GRAPHS}
    q |= {f"graph_stats_{n}": (lambda n: lambda s, d: graph(n, s, d).stats())(n) for n in GRAPHS}
    q |= {f"edges_freq_{n}_{k}": _freq(n, k) for n in ("rnd", "knn", "sup", "conv", "week") for k in KINDS}
    q |= {f"backbone_l{k}_{n}": _backbones(n, k) for n, most in LENGTHS.items() for k in range(2, most + 1)}
    q |= {
        "backbone_incremental_l4": _variant("incremental", 4), "backbone_binary_l7": _variant("binary", 7), "backbone_binary_l3": _variant("binary", 3), "backbone_l7_merge": _variant("merge", 7),
        "backbone_at_least_l4": _family(MiningRequest(l_min=4, support=Support.TRANSACTIONS)), "backbone_range_l2_l5": _family(MiningRequest(l_min=2, l_max=5, support=Support.TRANSACTIONS)),
        "backbone_longest": _longest, "backbone_published_prune_l2": _published_prune, "backbone_merge_roles": _merge_roles, "backbone_disjoint_l2": _disjoint,
        "path_orientation": _orientation, "path_total_order": _total_order, "palindromic_paths": _palindromes,
        "diameter_per_conv": lambda s, d: distance.diameter_per_graph(graph("conv", s, d)),
        "canonical_diameter_conv": lambda s, d: distance.canonical_diameters(graph("conv", s, d)).select("gid", "diameter", code_text().alias("labels"), F.array_join("vids", " ").alias("vids")),
        "vertex_levels_conv": lambda s, d: distance.vertex_levels(graph("conv", s, d), materialise(distance.canonical_diameters(graph("conv", s, d)), "diameters")).select("gid", "vid", "level"),
        "skinny_flags_conv": lambda s, d: distance.skinny_flags(graph("conv", s, d), 1),
    }
    q |= {k: (lambda n, l, s_: lambda s, d: _caterpillars(_grow(n, l, 1, s_, twigs=2)(s, d).patterns))(*v) for k, v in TWIGS.items()}
    sup_mi = dict(support=Support.MIN_IMAGE)
    q |= {
        "grow_l2_d1_sup": _patterns(_grow("sup", 2, 1, 8, **sup_mi)), "grow_knn_l3_d1": _patterns(_grow("knn", 3, 1, 2, twigs=3, **sup_mi)), "grow_knn_l4_d2": _patterns(_grow("knn", 4, 2, 2, twigs=2, **sup_mi)),
        "grow_unbounded_conv": _patterns(_grow("talks", 5, None, 2)), "grow_tree_conv": _patterns(_grow("conv", 5, 1, 2, mode="tree")), "grow_published_conv": _patterns(_grow("conv", 5, 1, 2, mode="published")),
        "grow_embeddings_conv": _patterns(_grow("conv", 4, 1, 2, Support.EMBEDDINGS)), "grow_dataflow_conv": _patterns(_grow("conv", 3, 1, 2, engine="dataflow")), "grow_colocated_conv": _patterns(_grow("conv", 3, 1, 2, engine="colocated")),
        "published_vs_complete_knn": _mode_difference, "published_vs_complete_cycles": _cycles,
        "closed_conv": _patterns(_grow("conv", 4, 1, 2, emit="closed")), "maximal_conv": _patterns(_grow("conv", 4, 1, 2, emit="maximal")),
        "stage_counts_by_l": _stage_counts, "largest_by_delta": _largest_by_delta, "linearity_of_growth": _linearity,
        "size_distribution": lambda s, d: measures.size_distribution(_grow("conv", 4, 1, 2)(s, d).patterns),
        "precision_ratio": lambda s, d: measures.precision_ratio(_grow("conv", 4, 1, 2)(s, d)), "entities_covered": lambda s, d: measures.entities(_grow("conv", 4, 1, 2)(s, d)),
        "join_key_strength": lambda s, d: measures.join_key_strength(tables("knn", s, d).of(4), [5, 6, 7]),
        "index_manifest": _index_manifest, "index_serve_range": _index_range,
        "framework_small_universe": _framework_table, "framework_constraints": _constraints,
        "summary_candidates": _summary_candidates, "find_embeddings_conv": _find_embeddings,
        "enum_then_filter_conv": lambda s, d: baselines.enumerate_then_filter(graph("conv", s, d), MiningRequest(length=3, delta=1, support=Support.TRANSACTIONS), max_edges=5).patterns,
        "complete_small": lambda s, d: baselines.mine_complete(graph("conv", s, d), 2, 4).patterns,
        "compression_beam": lambda s, d: baselines.mine_by_compression(graph("knn", s, d), beam=3, limit=9, max_edges=4),
        "ball_topk": lambda s, d: baselines.mine_by_balls(graph("knn", s, d), k=5, n_seeds=50, max_edges=5),
        "sample_maximal": lambda s, d: baselines.sample_maximal(graph("conv", s, d), 20, n_walks=4, max_edges=5),
        "summary_miner": lambda s, d: baselines.mine_by_summary(graph("knn", s, d), 10)[1],
    }
    return q | catalog_workloads.queries() | catalog_operators.queries()


def oracle_sql() -> dict[str, str]:
    sql = {f"graph_{n}_edges": catalog_sql.edges(n) for n in GRAPHS} | {f"graph_stats_{n}": catalog_sql.stats(n) for n in GRAPHS}
    sql |= {f"edges_freq_{n}_{k}": catalog_sql.support(n, 1, k, 2) for n in ("rnd", "knn", "sup", "conv", "week") for k in KINDS}
    sql |= {f"backbone_l{k}_{n}": catalog_sql.summary(n, k) for n, most in LENGTHS.items() for k in range(2, most + 1)}
    prune = f"""with {catalog_sql.graph_ctes("rnd")}, {catalog_sql.path_ctes(2)}, f as (select labs from p1 group by 1 having count(*) >= 2), k as (select labs from f union select list_reverse(labs) from f)
        select array_to_string(labs, ' ') as code, count(*) as support from p2 where labs[1:2] in (select labs from k) and labs[2:3] in (select labs from k) group by labs having count(*) >= 2"""
    conv3 = f"with {catalog_sql.graph_ctes('conv')}, {catalog_sql.path_ctes(3)}"
    most = " union all ".join(f"select {n} as len, code, support from ({catalog_sql.support('conv', n, 'transactions', 2)})" for n in range(4, 13))
    sql |= {
        "backbone_incremental_l4": catalog_sql.summary("knn", 4), "backbone_binary_l7": catalog_sql.summary("knn", 7), "backbone_binary_l3": catalog_sql.summary("knn", 3), "backbone_l7_merge": catalog_sql.summary("knn", 7),
        "backbone_at_least_l4": most, "backbone_range_l2_l5": catalog_sql.family("conv", [2, 3, 4, 5], "transactions", 2), "backbone_longest": f"select * from ({most}) qualify len = max(len) over ()",
        "backbone_published_prune_l2": prune,
        "path_orientation": f"{conv3} select gid, array_to_string(vids, ' ') as vids, array_to_string(labs, ' ') as labels, true as oriented, labs = list_reverse(labs) as palindrome from p3",
        "path_total_order": f"{conv3} select gid, array_to_string(k.l, ' ') as labels, array_to_string(k.i, ' ') as vids from (select gid, min(struct_pack(l := labs, i := vids)) as k from p3 group by 1)",
        "palindromic_paths": f"with {catalog_sql.graph_ctes('week')}, {catalog_sql.path_ctes(4)} select array_to_string(labs, ' ') as code, count(*) as embeddings from p4 where labs = list_reverse(labs) group by 1",
        "diameter_per_conv": catalog_sql.diameters("conv"), "canonical_diameter_conv": catalog_sql.canonical("conv"), "vertex_levels_conv": catalog_sql.levels("conv"), "skinny_flags_conv": catalog_sql.skinny("conv", 1),
        "published_vs_complete_cycles": _CYCLES_SQL, "index_manifest": _index_sql(True), "index_serve_range": _index_sql(False), "framework_small_universe": _FRAMEWORK_SQL,
        "summary_candidates": _summary_sql(), "find_embeddings_conv": _find_sql(),
    }
    sql |= {k: catalog_sql.twigs(n, length, sigma) for k, (n, length, sigma) in TWIGS.items()}
    return sql | catalog_workloads.oracle_sql() | catalog_operators.oracle_sql()


__all__ = ["closed", "graph", "maximal", "oracle_sql", "queries"]
