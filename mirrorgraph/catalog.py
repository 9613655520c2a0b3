"""Registry of the engine's queries and of the SQL that checks them."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from .model import Graph, stage
from .operators import attack, baselines, cost, disjoint, exact, graphs, igraph, mapping, patterns, payload, quotient, release, shapes, synth, utility, verify
from .plans.publish import publish
from .sources import build
from .sources.build import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}
K = 5


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return add


def copurchase(spark, sf_dir) -> Graph:
    """The graph, written once: what follows reads its edges several times."""
    g = build.copurchase(spark, sf_dir)
    return Graph(stage(g.vertices, "v"), stage(g.edges, "e"))


def single(spark, sf_dir, k=K, name="copurchase", of: Graph | None = None):
    """of: the graph, where it is written already."""
    g = of or build.GRAPHS[name](spark, sf_dir)
    g = of or Graph(stage(g.vertices, "v"), stage(g.edges, "e"))
    vm = stage(mapping.single_vertex(g, k), "vm")
    return g, vm


def made(spark, sf_dir, k=K, name="copurchase", objective="balanced", of: Graph | None = None):
    g, vm = single(spark, sf_dir, k, name, of)
    template, c = igraph.complete_edges(g, vm, k, objective)
    return g, vm, template, c


def published(spark, sf_dir, k=K, name="copurchase", method="single_vertex", of: Graph | None = None):
    """Graph, mapping, template, account, the published graph and its edges, by either method. of: as in single()."""
    if method == "frequency":
        g, p = frequent(spark, sf_dir, k, name)
        vm, template, c = p.vm, p.template, p.cost
    else:
        g, vm, template, c = made(spark, sf_dir, k, name, of=of)
    edges = stage(igraph.materialise(template, vm, g.edges), "published")
    vertices = vm.select("vid")
    return g, vm, template, c, Graph(vertices, edges.select("src", "dst")), edges


# --- graphs -----------------------------------------------------------------------------------------------------------

for _name in ("copurchase", "coline", "cosupply"):
    query(f"edges_{_name}", f"{O.graph(_name)} select src, dst from e")(lambda s, d, n=_name: build.GRAPHS[n](s, d).edges)


@query("edges_coevent_by_release", O.COEVENT_RELEASES + " select release, src, dst from ce")
def _(s, d):
    return build.coevent_edges(s, d)


@query("edges_threshold", O.COEVENT_PAIRS + " select src, dst, count(*) as n from cp group by 1, 2 having count(*) >= 2")
def _(s, d):
    return build.threshold_pairs(s, d)


@query("edges_knn", O.KNN)
def _(s, d):
    return build.knn(s, d).edges


@query("vertices_isolated", O.graph("copurchase") + " select vid from v where vid not in (select src from e union select dst from e)")
def _(s, d):
    return copurchase(s, d).degrees().where("degree = 0").select("vid")


@query("adjacency_sizes", O.graph("copurchase") + O.DEG + " select vid, degree from deg")
def _(s, d):
    return copurchase(s, d).degrees()


@query("average_degree", O.graph("copurchase") + " select (select count(*) from v) as n_v, count(*) as n_e, round(2 * count(*) / (select count(*) from v), 6) as avg_degree from e")
def _(s, d):
    return utility.size_report(copurchase(s, d)).withColumn("avg_degree", F.round("avg_degree", 6))


@query("induced_subgraph", O.graph("copurchase") + " select src, dst from e where src % 2 = 0 and dst % 2 = 0")
def _(s, d):
    g = copurchase(s, d)
    return build.induced(g, g.vertices.where("vid % 2 = 0")).edges


@query("kcore_2", O.KCORE2)
def _(s, d):
    return graphs.kcore(copurchase(s, d), 2).vertices


@query("components", O.graph("copurchase", True) + O.REACH + " select vid, min(seen) as root from reach group by 1")
def _(s, d):
    return graphs.components(copurchase(s, d))


for _d in (1, 2):
    query(f"neighbourhood_d{_d}", O.neighbourhood(_d))(lambda s, d, n=_d: graphs.neighbourhood(copurchase(s, d), 7, n).edges)


@query("sample_uniform", O.graph("copurchase") + ", c as (select vid from v order by md5('0:' || vid), vid limit 700) select src, dst from e where src in (from c) and dst in (from c)")
def _(s, d):
    return build.sample(copurchase(s, d), 700).edges


@query("sample_snowball")
def _(s, d):
    g = copurchase(s, d)
    return build.sample(g, 50, "snowball").edges


@query("default_max_edges", O.graph("copurchase") + " select greatest(1, floor(2 * count(*) / (select count(*) from v) + 0.5))::int as max_edges from e")
def _(s, d):
    return s.createDataFrame([(patterns.default_max_edges(copurchase(s, d)),)], "max_edges int")


# --- mapping, cut, published edges ------------------------------------------------------------------------------------

COST = "select n_v, n_e, n_e_pub, added, dropped_inside, crossing, edge_gap, edit_distance, k, kept_groups, slot_groups, sum_missing from account"


def account(spark, sf_dir, k, name="copurchase", objective="balanced") -> DataFrame:
    g, _, _, c = made(spark, sf_dir, k, name, objective)
    return spark.createDataFrame([cost.row(c, g.vertices.count())], cost.SCHEMA)


for _k in (2, 5, 10):
    query(f"mapping_single_vertex_k{_k}", O.mapped("copurchase", _k) + " select row, col, vid from vm")(
        lambda s, d, k=_k: single(s, d, k)[1].select("row", "col", "vid")
    )
    query(f"slot_groups_k{_k}", O.mapped("copurchase", _k) + " select row_lo, row_hi, present, missing from sg")(
        lambda s, d, k=_k: igraph.slot_groups(*(lambda g, vm: (g.edges, vm))(*single(s, d, k)), k)[0]
    )
    query(f"cut_balanced_k{_k}", O.cut("copurchase", _k) + COST)(lambda s, d, k=_k: account(s, d, k))
    query(f"published_edges_k{_k}", O.cut("copurchase", _k) + "select col, row_lo, row_hi, src, dst, is_added from pub")(
        lambda s, d, k=_k: published(s, d, k)[5].select("col", "row_lo", "row_hi", "src", "dst", "is_added")
    )

for _name in ("coline", "cosupply"):
    query(f"cost_{_name}_k10", O.cut(_name, 10) + COST)(lambda s, d, n=_name: account(s, d, 10, n))
for _o in ("edit_only", "add_all", "delete_all"):
    query(f"cut_{_o}", O.cut("copurchase", K, _o) + COST)(lambda s, d, o=_o: account(s, d, K, objective=o))


@query("mapping_functions_h", O.mapped("copurchase", K) + " select a.vid as src_vid, b.vid as dst_vid from vm a join vm b using (row) where a.col = 0 and b.col = 3")
def _(s, d):
    return mapping.h(single(s, d)[1], 0, 3)


@query("pivot_vm", O.mapped("copurchase", K) + " select row, " + ", ".join(f"max(vid) filter (col = {i}) as c{i}" for i in range(K)) + " from vm group by row")
def _(s, d):
    return mapping.wide(single(s, d)[1], K)


@query("missing_histogram", O.mapped("copurchase", K) + " select missing, count(*) as n from sg group by 1")
def _(s, d):
    g, vm = single(s, d)
    return igraph.slot_groups(g.edges, vm, K)[0].groupBy("missing").agg(F.count(F.lit(1)).alias("n"))


@query("template_edges", O.cut("copurchase", K) + "select row_lo, row_hi from kept")
def _(s, d):
    return made(s, d)[2].select("row_lo", "row_hi")


@query("padding_k7", O.mapped("copurchase", 7) + " select count(*) as cells, count(*) filter (vid < 0) as dummies, count(distinct row) as n_rows from vm")
def _(s, d):
    vm = single(s, d, 7)[1]
    return vm.agg(F.count(F.lit(1)).alias("cells"), F.count_if(F.col("is_dummy")).alias("dummies"), F.count_distinct("row").alias("n_rows"))


def costs(s, d) -> DataFrame:
    rows = []
    for name in ("copurchase", "coline", "cosupply"):
        for k in (2, 5, 10):
            g, _, _, c = made(s, d, k, name)
            rows.append((name, k, c.n_edges, k * c.x, abs(c.gap), c.edit_distance))
    return s.createDataFrame(rows, "graph string, k int, n_e long, n_e_pub long, edge_gap long, edit_distance long")


COSTS = O.all_costs()
for _op in ("rollup", "cube"):
    query(f"{_op}_cost", f"{COSTS} select graph, k, sum(edge_gap)::bigint as edge_gap, sum(edit_distance)::bigint as edit_distance from costs group by {_op}(graph, k)")(
        lambda s, d, op=_op: getattr(costs(s, d), op)("graph", "k").agg(F.sum("edge_gap").alias("edge_gap"), F.sum("edit_distance").alias("edit_distance"))
    )


@query("grouping_sets_cost", COSTS + " select graph, k, sum(edit_distance)::bigint as edit_distance from costs group by grouping sets ((graph), (k), ())")
def _(s, d):
    costs(s, d).createOrReplaceTempView("__costs")
    return s.sql("select graph, k, sum(edit_distance) as edit_distance from __costs group by grouping sets ((graph), (k), ())")


@query("cost_report", COSTS + " select * from costs")
def _(s, d):
    return costs(s, d)


@query("cost_pick_best", O.pick_best())
def _(s, d):
    g = copurchase(s, d)
    rows = []
    for order in ("degree", "id"):
        _, c = igraph.complete_edges(g, mapping.single_vertex(g, K, order), K)
        rows.append((abs(c.gap), c.edit_distance, order))
    return cost.better(s.createDataFrame(rows, "edge_gap long, edit_distance long, method string"))


@query("edit_distance_full_outer", O.cut("copurchase", K) + "select count(*) as edit_distance, count(*) filter (e.src is null) as added, count(*) filter (p.src is null) as lost from e full join (select src, dst from pub) p on p.src = e.src and p.dst = e.dst where e.src is null or p.src is null")
def _(s, d):
    g, *_, pub, _ = published(s, d)
    return cost.edit_distance(g.edges, pub.edges)


@query("anonymisation_cost", O.cut("copurchase", K) + "select abs(edge_gap)::bigint as edge_gap, edit_distance from account")
def _(s, d):
    g, *_, pub, _ = published(s, d)
    return cost.anonymisation_cost(g.edges, pub.edges)


@query("retained_share", O.cut("copurchase", K) + "select round((select count(*) from pub where not is_added) / (select count(*) from e), 6) as retained, round(avg(is_added::int), 6) as invented from pub")
def _(s, d):
    g, *_, pub, _ = published(s, d)
    return utility.retained(g.edges, pub.edges).select(F.round("retained", 6).alias("retained"), F.round("invented", 6).alias("invented"))


# --- checks -----------------------------------------------------------------------------------------------------------


def none_of(*names: str) -> str:
    return "select * from (values " + ", ".join(f"('{n}', 0::bigint)" for n in names) + ') t("check", violations)'


@query("check_k_isomorphic", none_of("edge between copies", "edge outside the mapping", "incomplete slot group", "vertex in several cells", "incomplete row"))
def _(s, d):
    *_, vm, _, _, pub, _ = (None, *published(s, d))
    return verify.k_isomorphic(vm, pub.edges, K)


@query("check_vm_partition", none_of("vertex missing", "vertex invented"))
def _(s, d):
    g, vm = single(s, d)
    return verify.partition(g, vm)


@query("check_rotations", "select s::int as shift, 0::bigint as broken_edges, 0::bigint as fixed_vertices from range(1, 5) t(s)")
def _(s, d):
    _, vm, _, _, pub, _ = published(s, d)
    return verify.rotations(vm, pub.edges, K)


@query("check_cut_bound", "select 'copurchase' as graph, k, true as stated, true as sharper from (values (2), (5), (10)) t(k)")
def _(s, d):
    rows = []
    for k in (2, 5, 10):
        c = made(s, d, k)[3]
        rows.append(("copurchase", k, *verify.cut_bound(c.gap, c.crossing, c.sum_missing, k)))
    return s.createDataFrame(rows, "graph string, k int, stated boolean, sharper boolean")


PROBES = {"edge": attack.EDGE, "wedge": attack.WEDGE, "triangle": attack.TRIANGLE, "star3": attack.STAR3}


@query("check_probe_balance", none_of(*PROBES))
def _(s, d):
    _, vm, _, _, pub, _ = published(s, d)
    return verify.soundness(pub, vm, PROBES, K)


@query("check_quotient_equals_direct", none_of("degree", "clustering", "triangle candidates"))
def _(s, d):
    _, vm, template, _, pub, _ = published(s, d)
    q = quotient.template_graph(template, vm)
    parts = []
    for name, f in (("degree", utility.degree_distribution), ("clustering", utility.clustering)):
        a, b = quotient.scale(f(q), K).select("value", "n"), f(pub).select("value", "n")
        parts.append((name, a.exceptAll(b).unionByName(b.exceptAll(a))))
    a = quotient.candidates(attack.candidates(q.edges, attack.TRIANGLE), vm)
    b = attack.candidates(pub.edges, attack.TRIANGLE)
    parts.append(("triangle candidates", a.exceptAll(b).unionByName(b.exceptAll(a))))
    return verify._rows(s, parts)


@query("check_compound_ids", none_of("compound id on other than k nodes"))
def _(s, d):
    return verify.compound(release.nodes(single(s, d)[1]), K)


@query("check_largest_components", O.LARGEST)
def _(s, d):
    _, vm, _, _, pub, _ = published(s, d)
    return verify.largest_components(pub, K, vm=vm).withColumn("bound", F.col("bound").cast("double"))


METHODS = ("single_vertex", "frequency")


@query("check_effort", " union all ".join(f"select '{m}' as method, * from ({none_of('more steps than rows', 'more edits than the worst case')})" for m in METHODS))
def _(s, d):
    rows = []
    for method in METHODS:
        g, vm, _, c, _, _ = published(s, d, 10, "coline", method)
        if method == "frequency":
            steps, account_ = frequent(s, d, 10, "coline")[1].counters["steps"], c.first().asDict()
        else:
            steps, account_ = vm.agg(F.count_distinct("row")).first()[0], dict(zip((f.split()[0] for f in cost.SCHEMA.split(", ")), cost.row(c, g.vertices.count()), strict=True))
        rows += [(method, *r) for r in verify.effort(vm.count(), 10, steps, account_)]
    return s.createDataFrame(rows, 'method string, `check` string, violations long')


RELEASE_CHECKS = ("edge between copies", "edge outside the mapping", "incomplete slot group", "vertex in several cells", "incomplete row", "vertex missing", "vertex invented", "compound id on other than k nodes")


@query("check_release_series", " union all ".join(f"select {r}::int as release, * from ({none_of(*RELEASE_CHECKS)})" for r in range(2)))
def _(s, d):
    """Two releases of the events, each published by the frequency method, each checked by itself."""
    made_ = []
    for r in range(2):
        g = build.coevent(s, d, r)
        g = Graph(stage(g.vertices), stage(g.edges))
        p = release.publish(g, K, max_edges=1)
        made_.append((g, p.vm, igraph.materialise(p.template, p.vm)))
    return verify.series(made_, K)


# --- patterns ---------------------------------------------------------------------------------------------------------


@query("occurrences_size2", O.graph("copurchase") + O.ADJ + " select a.nbr as p, a.vid as m, b.nbr as q from adj a join adj b on a.vid = b.vid and a.nbr < b.nbr")
def _(s, d):
    occ = patterns.occurrences(copurchase(s, d), 2, covered=False)
    return occ.select(F.least(F.col("vids")[1], F.col("vids")[2]).alias("p"), F.col("vids")[0].alias("m"), F.greatest(F.col("vids")[1], F.col("vids")[2]).alias("q"))


@query("pattern_classes_size3", O.CLASSES3 + " select code, count(*) as freq from c group by 1")
def _(s, d):
    return patterns.edge_sets(copurchase(s, d).edges, 3).groupBy(patterns.degree_code().alias("code")).agg(F.count(F.lit(1)).alias("freq"))


@query("occurrences_size3", O.CLASSES3 + " select code, a, b, c from c")
def _(s, d):
    sets = patterns.edge_sets(copurchase(s, d).edges, 3)
    text = lambda i: F.concat_ws("-", F.col("elist")[i]["src"], F.col("elist")[i]["dst"])
    return sets.select(patterns.degree_code().alias("code"), text(0).alias("a"), text(1).alias("b"), text(2).alias("c"))


@query("pattern_frequency", O.FREQ)
def _(s, d):
    g = copurchase(s, d)
    parts = [patterns.edge_sets(g.edges, z).agg(F.lit(z).alias("size"), F.count(F.lit(1)).alias("n")) for z in (1, 2, 3)]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query("pattern_degree_stats", O.graph("copurchase") + O.DEG + O.ADJ + ", o as (select greatest(x.degree, y.degree, z.degree) as m from adj a join adj b on a.vid = b.vid and a.nbr < b.nbr join deg x on x.vid = a.vid join deg y on y.vid = a.nbr join deg z on z.vid = b.nbr) select count(*) as freq, max(m) as max_deg, count(*) filter (m = (select max(m) from o)) as max_deg_count from o")
def _(s, d):
    occ = stage(patterns.occurrences(copurchase(s, d), 2, covered=False))
    return patterns.statistics(occ).select("freq", "max_deg", "max_deg_count")


@query("occurrences_cover", O.COVER)
def _(s, d):
    g = copurchase(s, d)
    return patterns.cover(g, 4).select(F.size("elist").alias("n_e"), F.array_min(F.transform("elist", lambda e: e["src"])).alias("least"))


@query("conflict_graph", "with o as (select distinct l_orderkey::varchar as o, l_suppkey as s from lineitem where l_quantity >= 50) select distinct x.o as a, y.o as b from o x join o y on x.s = y.s and x.o < y.o")
def _(s, d):
    """Orders as occurrences on the suppliers of their lines of at least 50: those that share one."""
    lines = table(s, d, "lineitem").where("l_quantity >= 50")
    occ = lines.groupBy(F.col("l_orderkey").cast("string").alias("occ_id")).agg(F.collect_set("l_suppkey").alias("vids"))  # up to 7 lines
    return disjoint.conflicts(occ)


@query("conflict_pairs_cosupply", O.graph("cosupply") + O.DEG + " select coalesce(sum(degree * (degree - 1) // 2), 0)::bigint as n from deg")
def _(s, d):
    """Pairs of edges that share a vertex: the conflict graph of one-edge occurrences."""
    occ = stage(patterns.occurrences(build.cosupply(s, d), 1))
    return disjoint.conflicts(occ).agg(F.count(F.lit(1)).alias("n"))


@query("disjoint_bound_cosupply", "select 'greedy' as method, true as disjoint, true as as_many_as_promised")
def _(s, d):
    """Whether the greedy selection of edges keeps its promise: f / (d + 1) disjoint ones, d the mean conflict degree."""
    occ = stage(patterns.occurrences(build.cosupply(s, d), 1))
    chosen = stage(disjoint.greedy(occ, "exact"))
    f, n, links = occ.count(), chosen.count(), disjoint.conflicts(occ).count()
    apart = chosen.select(F.explode("vids").alias("vid")).groupBy("vid").count().where("count > 1").isEmpty()
    return s.createDataFrame([("greedy", apart, n * (2 * links / f + 1) >= f if f else True)], "method string, disjoint boolean, as_many_as_promised boolean")


@query("linkage_any_path", O.cut("cosupply", K, more=O.PUBADJ).replace("with ", "with recursive ", 1) + """, preach(vid, seen) as (select vid, vid from (select distinct vid from padj) union select r.vid, p.nbr from preach r join padj p on p.vid = r.seen),
  ca as (select distinct a.vid from padj a join padj b on b.vid = a.nbr join padj c on c.vid = b.nbr and c.nbr = a.vid), cb as (select distinct vid from padj),
  n as (select (select count(*) from ca) * (select count(*) from cb) - (select count(*) from ca where vid in (from cb)) as pairs),
  l as (select count(*) as linked from preach where vid <> seen and vid in (from ca) and seen in (from cb))
  select pairs, linked, case when pairs > 0 then round(linked / pairs, 6) end as probability from n, l""")
def _(s, d):
    return attack.linkage(published(s, d, K, "cosupply")[4].edges, attack.TRIANGLE, attack.EDGE).withColumn("probability", F.round("probability", 6))


_LINES = "with w as (select distinct l_orderkey, l_linenumber from lineitem where l_quantity >= 49), o as (select l_orderkey from w group by 1 having count(*) >= 2)"


def star_occurrences(s, d) -> DataFrame:
    """Of orders with two or more lines of at least 49: each line by itself, and the order as an occurrence that meets all of
    its lines. The conflict graph is a star an order, of which the lines are the largest disjoint set."""
    lines = table(s, d, "lineitem").where("l_quantity >= 49").select("l_orderkey", F.col("l_linenumber").cast("long").alias("line")).distinct()
    own = lines.select(F.concat_ws("-", "l_orderkey", "line").alias("occ_id"), "l_orderkey", (F.col("l_orderkey") * 8 + F.col("line")).alias("vid"))
    whole = own.groupBy("l_orderkey").agg(F.sort_array(F.collect_list("vid")).alias("vids")).where(F.size("vids") > 1)  # up to 7 lines
    single = own.join(whole.select("l_orderkey"), "l_orderkey", "left_semi").select("occ_id", F.array("vid").alias("vids"), F.lit(1).alias("n_v"))
    return stage(single.unionByName(whole.select(F.concat(F.lit("o"), "l_orderkey").alias("occ_id"), "vids", F.size("vids").alias("n_v"))), "occ")


@query("disjoint_exact_fixture", _LINES + " select l_orderkey || '-' || l_linenumber as occ_id from w where l_orderkey in (from o)")
def _(s, d):
    return disjoint.exact(star_occurrences(s, d)).select("occ_id")


@query("disjoint_greedy_fixture", _LINES + " select l_orderkey || '-' || l_linenumber as occ_id from w where l_orderkey in (from o)")
def _(s, d):
    return disjoint.greedy(star_occurrences(s, d), "exact").select("occ_id")


@query("disjoint_rounds_edges")
def _(s, d):
    occ = stage(patterns.occurrences(build.cosupply(s, d), 1))
    return disjoint.rounds(occ, [-F.col("max_deg")]).select("vids")


@query("shrink_list", """with o as (select count(*) - 1 as e from lineitem group by l_orderkey having count(*) between 2 and 4),
  p as (select e, unnest(range(0, e)) as j from o)
  select case j when 0 then '1:' when 1 then '2:0-1' else '3:0-1,0-2' end as code, (j + 1)::int as n, sum(case when j = 0 then e + 1 when j = 1 or j = e - 1 then e end)::bigint as times from p group by 1, 2""")
def _(s, d):
    """Orders of two to four lines as stars, the first line in the middle: connected proper parts of them all, by code."""
    from .functions import surface

    surface.register(s, build.cosupply(s, d))
    sizes = table(s, d, "lineitem").groupBy("l_orderkey").count().where("count between 2 and 4").groupBy("count").agg(F.count(F.lit(1)).alias("n_orders"))
    leaves = F.transform(F.sequence(F.lit(1), F.col("count") - 1), lambda i: F.concat(F.lit("0-"), i))
    sizes.select(F.concat(F.col("count"), F.lit(":"), F.concat_ws(",", leaves)).alias("star"), "n_orders").createOrReplaceTempView("__stars")
    return s.sql("select t.code, size(t.positions) as n, sum(n_orders) as times from __stars, lateral graph_shrink(star) t group by all")


# --- synthesis --------------------------------------------------------------------------------------------------------


_MADE: dict[tuple, tuple] = {}
_GRAPHS: dict[tuple, tuple[Graph, dict]] = {}


def frequent(s, d, k=K, name="copurchase", max_edges=None, **options):
    """The graph and its publication by the frequency method, with patterns of its average degree. Made once a session for all
    queries that measure it; the tables are written ones. All publications of a graph share it and their first selection's counts."""
    key = (s.sparkContext.applicationId, d, k, name, max_edges, *sorted(options.items()))
    if key not in _MADE:
        if key[:2] + (name,) not in _GRAPHS:
            g = build.GRAPHS[name](s, d)
            _GRAPHS[key[:2] + (name,)] = Graph(stage(g.vertices), stage(g.edges)), {}
        g, shared = _GRAPHS[key[:2] + (name,)]
        p = publish(g, k, "frequency", max_edges=max_edges, shared=shared, **options)
        _MADE[key] = g, replace(p, template=stage(p.template, "template"))
    return _MADE[key]


@query("synth_frequency_checks", none_of("edge between copies", "edge outside the mapping", "incomplete slot group", "vertex in several cells", "incomplete row", "vertex missing", "vertex invented"))
def _(s, d):
    g, p = frequent(s, d)
    edges = igraph.materialise(p.template, p.vm)
    return verify.k_isomorphic(p.vm, edges, K).unionByName(verify.partition(g, p.vm))


@query("synth_frequency_cost")
def _(s, d):
    return frequent(s, d)[1].cost


@query("synth_global_search_checks", none_of("edge between copies", "edge outside the mapping", "incomplete slot group", "vertex in several cells", "incomplete row"))
def _(s, d):
    _, p = frequent(s, d, 5, "coline", search="global", policy="rotate")
    return verify.k_isomorphic(p.vm, igraph.materialise(p.template, p.vm), 5)


@query("synth_frequency_mapping")
def _(s, d):
    return frequent(s, d, 10, "coline")[1].vm


@query("synth_frequency_mapping_cosupply_checks", none_of("edge between copies", "edge outside the mapping", "incomplete slot group", "vertex in several cells", "incomplete row", "vertex missing", "vertex invented"))
def _(s, d):
    g, p = frequent(s, d, 10, "cosupply")
    return verify.k_isomorphic(p.vm, igraph.materialise(p.template, p.vm), 10).unionByName(verify.partition(g, p.vm))


@query("chooser_checks", none_of("edge between copies", "edge outside the mapping", "incomplete slot group", "vertex in several cells", "incomplete row", "vertex missing", "vertex invented"))
def _(s, d):
    """The baseline synthesis with a chooser of its own: stars of three edges."""
    g = build.coline(s, d)
    g = Graph(stage(g.vertices), stage(g.edges))
    vm = synth.baseline(g, K, synth.largest_star(3))
    template, _c = igraph.complete_edges(g, vm, K)
    return verify.k_isomorphic(vm, igraph.materialise(template, vm), K).unionByName(verify.partition(g, vm))


@query("column_policies")
def _(s, d):
    """What the choice of columns changes: policy and account, on the co-line graph with patterns of two edges."""
    parts = [frequent(s, d, K, "coline", 2, policy=p)[1].cost.withColumn("policy", F.lit(p)) for p in ("rank", "rotate", "locality")]
    return reduce(DataFrame.unionByName, parts)


@query("work_counters")
def _(s, d):
    counters = frequent(s, d, 10, "coline")[1].counters
    return s.createDataFrame([(k, int(v)) for k, v in sorted(counters.items())], "metric string, value long")


EIGHT = {
    "a": "1-2 1-3 1-4 1-5 5-6", "b": "1-2 1-3 1-4 1-5 5-6", "c": "1-2 2-3 3-4 4-5 5-6", "d": "1-2 2-3 3-4 4-5 3-6",
    "e": "1-2 1-3 1-4 1-5 1-6 6-7", "f": "1-2 1-3 1-4 1-5 1-6", "r": "1-2 2-3 1-3 3-4 4-5", "s": "1-2 2-3 1-3 3-4",
}


def eight_components(s) -> Graph:
    """Our reconstruction of the worked example: components a-f, r, s; vertex 10 * component + number."""
    from .model import graph_of

    edges = [tuple(10 * i + int(v) for v in e.split("-")) for i, text in enumerate(EIGHT.values()) for e in text.split()]
    return graph_of(s, sorted({v for e in edges for v in e}), edges)


@query("synth_example_fixture", "select 40::bigint as n_e, 40::bigint as n_e_pub, 2::bigint as added, 1::bigint as dropped_inside, 1::bigint as crossing, 4::bigint as edit_distance, 21::bigint as slot_groups")
def _(s, d):
    p = publish(eight_components(s), 2, "frequency", max_edges=5)
    return p.cost.select("n_e", "n_e_pub", "added", "dropped_inside", "crossing", "edit_distance", "slot_groups")


@query("complete_ablation")
def _(s, d):
    """Completion with and without the memo, from two disjoint occurrences of each class of three edges on the co-supply graph."""
    from .operators import within
    from .operators.complete import complete

    g = build.cosupply(s, d)
    g = Graph(stage(g.vertices), stage(g.edges))
    chosen, _n, _classes = within.selected(g, g.degrees(), 3, 1)
    first = chosen.withColumn("__n", F.row_number().over(Window.partitionBy("code").orderBy("occ_id"))).where(F.col("__n") <= 2)
    known: dict[str, list[tuple[int, ...]]] = {}
    for r in sorted(first.collect(), key=lambda r: (r["code"], r["occ_id"])):  # two a class
        known.setdefault(r["code"], []).append(tuple(r["vids"]))
    held = {v for occ in known.values() for o in occ for v in o}
    pool = sorted(held | {r["vid"] for r in g.vertices.orderBy("vid").limit(60).collect()})
    rows = []
    for memo in (True, False):
        out, work = complete(known, {}, pool, {}, 4, memo)
        rows.append((memo, len(out), work.tests, work.memo_hits, work.completed, work.fillers))
    return s.createDataFrame(rows, "memo boolean, n_rows long, tests long, memo_hits long, completed long, fillers long")


# --- content ----------------------------------------------------------------------------------------------------------


@query("grouped_content_customers", O.groups("select c_custkey as vid from customer", K) + " select group_id, list_sort(list(vid)) as members, count(*) as n from grp group by 1")
def _(s, d):
    contents = table(s, d, "customer").select(F.col("c_custkey").alias("vid"), F.col("c_acctbal").alias("content"))
    return payload.publish_grouped(contents, K).select("group_id", "members", F.size("contents").cast("long").alias("n"))


@query("grouped_content_documents", O.groups("select doc_id as vid from documents", K) + " select group_id, count(*) as n, sum(n_chars)::bigint as chars from grp join documents on doc_id = vid group by 1")
def _(s, d):
    docs = table(s, d, "documents").select(F.col("doc_id").alias("vid"), F.struct("text", "n_chars").alias("content"))
    out = payload.publish_grouped(docs, K)
    return out.select("group_id", F.size("contents").cast("long").alias("n"), F.aggregate("contents", F.lit(0).cast("long"), lambda a, c: a + c["n_chars"]).alias("chars"))


_SCREEN = O.screened("text")


@query("screened_documents", f"select doc_id, {_SCREEN} as text from documents")
def _(s, d):
    return payload.screen(table(s, d, "documents"), ["text"]).select("doc_id", "text")


@query("screened_conversations", f"select conv_id, turn, {_SCREEN} as text from conversations")
def _(s, d):
    return payload.screen(table(s, d, "conversations"), ["text"]).select("conv_id", "turn", "text")


@query("group_label_diversity", O.groups("select doc_id as vid from documents", K) + " select group_id, count(*) as n, count(distinct quality) as kinds from grp join labels on doc_id = vid group by 1")
def _(s, d):
    docs = table(s, d, "documents").select(F.col("doc_id").alias("vid"))
    own = payload.groups(docs, K).join(table(s, d, "labels"), F.col("vid") == F.col("doc_id"))
    return own.groupBy("group_id").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("quality").alias("kinds"))


# --- attacks ----------------------------------------------------------------------------------------------------------

for _p in PROBES:
    query(f"candidates_{_p}", O.graph("copurchase") + O.ADJ + O.DEG + f" {O.CANDIDATES[_p]}")(lambda s, d, p=_p: attack.candidates(copurchase(s, d).edges, PROBES[p]))


@query("reidentify_before_after", O.cut("copurchase", K, more=O.ADJ + O.PUBADJ) + O.REIDENTIFY)
def _(s, d):
    g, *_, pub, _ = published(s, d)
    some = {p: PROBES[p] for p in ("edge", "wedge", "star3")}
    a = attack.reidentify(g.edges, some).withColumn("stage", F.lit("before"))
    b = attack.reidentify(pub.edges, some).withColumn("stage", F.lit("after"))
    return a.unionByName(b).withColumn("probability", F.round("probability", 6))


@query("degree_classes", O.graph("copurchase") + O.DEG + " select degree, count(*) as n, round(1 / count(*), 6) as probability from deg group by 1")
def _(s, d):
    return attack.degree_classes(copurchase(s, d)).withColumn("probability", F.round("probability", 6))


for _l in (1, 2):
    query(f"linkage_length{_l}", O.cut("cosupply", K, more=O.ADJ + O.PUBADJ) + O.linkage(_l))(
        lambda s, d, n=_l: attack.linkage(published(s, d, K, "cosupply")[4].edges, attack.TRIANGLE, attack.EDGE, n).withColumn("probability", F.round("probability", 6))
    )


@query("k_security_edge", O.cut("cosupply", K, more=O.ADJ + O.PUBADJ) + O.SECURITY)
def _(s, d):
    out = attack.k_security(published(s, d, K, "cosupply")[4].edges, attack.TRIANGLE, attack.EDGE, 1, K)
    return out.withColumn("probability", F.round("probability", 6))


@query("planted_pattern_before_after")
def _(s, d):
    g = build.cosupply(s, d)
    g = Graph(stage(g.vertices), stage(g.edges))
    clique = attack.Probe(tuple((i, j) for i in range(5) for j in range(i)))
    planted, _ids = attack.plant(g, clique, [1, 2, 3], 10_000_000)
    planted = Graph(stage(planted.vertices), stage(planted.edges))
    p = publish(planted, K, "single_vertex")
    after = stage(igraph.materialise(p.template, p.vm))
    a = attack.reidentify(planted.edges, {"clique": clique}).withColumn("stage", F.lit("before"))
    return a.unionByName(attack.reidentify(after, {"clique": clique}).withColumn("stage", F.lit("after")))


@query("release_intersection", O.INTERSECTION)
def _(s, d):
    """Users who fit an edge probe in each of three releases of the events; and, of the compound ids that hold one of
    them, how many nodes carry each."""
    found = []
    for r in range(3):
        edges = stage(build.coevent(s, d, r).edges)
        found.append(attack.candidates(edges, attack.EDGE))
    left = stage(attack.intersect(found), "left")
    simple = left.agg(F.lit("simple").alias("ids"), F.count(F.lit(1)).alias("n"))
    g = build.coevent(s, d, 0)
    vm = stage(mapping.single_vertex(Graph(stage(g.vertices), stage(g.edges)), K), "vm")
    own = release.nodes(vm).select(F.explode("cid").alias("vid")).join(left, "vid").agg(F.lit("compound").alias("ids"), F.count(F.lit(1)).alias("n"))
    return simple.unionByName(own)


@query("neighbourhood_attack")
def _(s, d):
    """Sampled vertices whose neighbourhood the attacker knows: how many fit before and after publishing (k = 5), which
    is at least k after; and the chance that such a one is linked to an end of any edge, which re-identification alone
    does not tell."""
    g, _, _, _, pub, _ = published(s, d, K, "coline")
    some = [r["vid"] for r in g.degrees().where("degree between 2 and 4").orderBy(F.md5(F.col("vid").cast("string")), "vid").limit(3).collect()]
    probes = {f"{v}, d = 1": attack.neighbourhood_probe(g, v, 1) for v in some}
    probes[f"{some[0]}, d = 2, part"] = attack.neighbourhood_probe(g, some[0], 2, partial=4)
    before = attack.reidentify(g.edges, probes).withColumn("stage", F.lit("before"))
    return before.unionByName(attack.reidentify(pub.edges, probes).withColumn("stage", F.lit("after")))


# --- releases ---------------------------------------------------------------------------------------------------------


def customers(s, d) -> DataFrame:
    return table(s, d, "customer").select(F.col("c_custkey").alias("vid"))


@query("churn_ids", O.CHURN + " select release, vid from ids")
def _(s, d):
    return release.churn(customers(s, d))


@query("retained_id_share", O.CHURN + O.RETAINED)
def _(s, d):
    return baselines.retain_deleted(stage(release.churn(customers(s, d)))).withColumn("share", F.round("share", 6))


@query("compound_ids", O.mapped("copurchase", K) + " select row, list_sort(list(vid) filter (vid >= 0)) as cid from vm group by row")
def _(s, d):
    return release.compound(single(s, d)[1])


@query("id_sizes", O.CHURN + " select release, 10 as compound, round(19 + (select count(*) from ids where release = 1) / count(*), 6) as generalised_bound from ids group by release")
def _(s, d):
    sizes = release.churn(customers(s, d)).groupBy("release").agg(F.count(F.lit(1)).alias("n"))
    first = sizes.where("release = 1").first()["n"]
    return sizes.select("release", F.lit(10).alias("compound"), F.round(F.lit(19) + F.lit(first) / F.col("n"), 6).alias("generalised_bound"))


@query("release_cost_series", O.RELEASE_COSTS)
def _(s, d):
    out = None
    for r in range(10):
        g = build.coevent(s, d, r)
        part = release.publish(Graph(stage(g.vertices), stage(g.edges)), K, "single_vertex").cost.withColumn("release", F.lit(r))
        out = part if out is None else out.unionByName(part)
    return out


# --- utility ----------------------------------------------------------------------------------------------------------


def rounded_shares(df: DataFrame) -> DataFrame:
    return df.withColumn("value", F.round("value", 6)).withColumn("frac", F.round("frac", 6))


def random_of(s, d, of: Graph | None = None) -> Graph:
    g = of or copurchase(s, d)
    r = baselines.random_graph(g, g.edges.count())
    return Graph(r.vertices, stage(r.edges))


VERSIONS = {
    "original": lambda s, d: copurchase(s, d),
    "published": lambda s, d: published(s, d)[4],
    "random": random_of,
    "frequency": lambda s, d: published(s, d, 10, method="frequency")[4],
}
for _v in VERSIONS:
    _sql = {n: None if _v == "frequency" else O.version(_v, K, r) + t for n, r, t in (("degree", False, O.DEGREE_DIST), ("clustering", False, O.CLUSTERING), ("paths", True, O.PATHS))}
    query(f"degree_distribution_{_v}", _sql["degree"])(lambda s, d, v=_v: rounded_shares(utility.degree_distribution(VERSIONS[v](s, d))))
    query(f"clustering_{_v}", _sql["clustering"])(lambda s, d, v=_v: rounded_shares(utility.clustering(VERSIONS[v](s, d))))
    query(f"path_lengths_{_v}", _sql["paths"])(lambda s, d, v=_v: rounded_shares(utility.path_lengths(VERSIONS[v](s, d))))

MEASURES = {"degree": utility.degree_distribution, "path length": utility.path_lengths, "clustering": utility.clustering}


@query("experiment_utility_k10")
def _(s, d):
    """How far each measure's distribution is from the original's: published by either method at k = 10, and random."""
    g, _, _, _, pub, _ = published(s, d, 10, method="frequency")
    versions = {"frequency": pub, "single_vertex": published(s, d, 10, of=g)[4], "random": random_of(s, d, g)}
    out = []
    for measure, f in MEASURES.items():
        a = stage(f(g), "original")
        out += [utility.compare(a, f(v)).withColumns({"measure": F.lit(measure), "version": F.lit(name)}) for name, v in versions.items()]
    return reduce(DataFrame.unionByName, out)


@query("experiment_cost_k10")
def _(s, d):
    """The account of either method on each graph at k = 10, and what each keeps of the original edges."""
    out = []
    for name in ("copurchase", "coline", "cosupply"):
        for method in METHODS:
            g, _, _, _, pub, _ = published(s, d, 10, name, method)
            kept = utility.retained(g.edges, pub.edges).withColumns({"graph": F.lit(name), "method": F.lit(method)})
            both = cost.anonymisation_cost(g.edges, pub.edges).withColumn("__one", F.lit(1))
            out.append(kept.withColumn("__one", F.lit(1)).join(both, "__one").drop("__one"))
    return reduce(DataFrame.unionByName, out)


@query("utility_by_k_frequency")
def _(s, d):
    """Degree distributions by the frequency method over k, on the co-line graph, with the share of edges kept."""
    out = []
    for k in (5, 10, 15, 20):
        g, _, _, _, pub, _ = published(s, d, k, "coline", "frequency")
        near = utility.compare(utility.degree_distribution(g), utility.degree_distribution(pub)).withColumns({"k": F.lit(k), "__one": F.lit(1)})
        out.append(near.join(utility.retained(g.edges, pub.edges).withColumn("__one", F.lit(1)), "__one").drop("__one"))
    return reduce(DataFrame.unionByName, out)


@query("experiment_runtime")
def _(s, d):
    """Seconds and steps of the frequency synthesis over k on the co-line graph, and on the denser co-supply graph: what
    run time depends on. Made anew, from written graphs."""
    rows = []
    for name, k in (("coline", 5), ("coline", 10), ("coline", 20), ("cosupply", 10)):
        g = build.GRAPHS[name](s, d)
        g = Graph(stage(g.vertices), stage(g.edges))
        began = time.time()
        p = publish(g, k, "frequency")
        c = p.cost.first()
        rows.append((name, k, c["n_v"], c["n_e"], p.counters["max_edges"], p.counters["occurrences"], p.counters["steps"], time.time() - began))
    return s.createDataFrame(rows, "graph string, k int, n_v long, n_e long, max_edges int, occurrences long, steps int, seconds double")


@query("random_graph_edges", O.version("random", K) + " select src, dst from ge")
def _(s, d):
    return random_of(s, d).edges


@query("path_lengths_same_copy")
def _(s, d):
    _, vm, _, _, pub, _ = published(s, d)
    return utility.path_lengths(pub, 500, "same_copy", vm)


@query("distribution_distances", O.DISTANCES)
def _(s, d):
    a = utility.degree_distribution(VERSIONS["original"](s, d))
    out = None
    for v in ("published", "random"):
        part = utility.compare(a, utility.degree_distribution(VERSIONS[v](s, d))).withColumn("version", F.lit(v))
        out = part if out is None else out.unionByName(part)
    return out.select("version", *(F.round(c, 6).alias(c) for c in ("l1_half", "ks", "wasserstein")))


@query("utility_by_k", O.UTILITY_BY_K)
def _(s, d):
    a, out = utility.degree_distribution(copurchase(s, d)), None
    for k in (5, 10, 15, 20):
        part = utility.compare(a, utility.degree_distribution(published(s, d, k)[4])).withColumn("k", F.lit(k))
        out = part if out is None else out.unionByName(part)
    return out.select("k", *(F.round(c, 6).alias(c) for c in ("l1_half", "ks", "wasserstein")))


@query("placement_share_frequency")
def _(s, d):
    return utility.symmetry(frequent(s, d, 10, "coline")[1].vm)


@query("placement_share", O.mapped("copurchase", K) + " select 'single' as origin, count(*) as n, 1.0::double as share from vm where vid >= 0")
def _(s, d):
    return utility.symmetry(single(s, d)[1])


# --- operators around the methods -------------------------------------------------------------------------------------

for _hint in ("broadcast", "merge", "shuffle_hash"):
    _sql = "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1"
    query(f"join_{_hint}", _sql)(
        lambda s, d, h=_hint: table(s, d, "customer")
        .join(table(s, d, "nation").hint(h), F.col("c_nationkey") == F.col("n_nationkey"))
        .groupBy("n_name")
        .agg(F.count(F.lit(1)).alias("n"))
    )
for _kind, _word in (("left_semi", "exists"), ("left_anti", "not exists")):
    query(f"join_{_kind}", f"select c_custkey from customer where {_word} (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000)")(
        lambda s, d, k=_kind: table(s, d, "customer")
        .join(table(s, d, "orders").where("o_totalprice > 200000").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", k)
        .select("c_custkey")
    )


@query("join_range_60s", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_id < b.event_id and abs(epoch(a.ts) - epoch(b.ts)) <= 60")
def _(s, d):
    e = table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    a = e.withColumn("bin", F.explode(F.array(*(F.floor(F.col("t") / 60_000_000) + i for i in (-1, 0, 1)))))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), F.floor(F.col("t") / 60_000_000).alias("bin"))
    met = a.join(b, ["user_id", "bin"]).where((F.col("event_id") < F.col("b")) & (F.abs(F.col("t") - F.col("tb")) <= 60_000_000))
    return met.select(F.col("event_id").alias("a"), "b")


@query("join_as_of", "select c_custkey, max(o_orderdate) as last_order from customer join orders on o_custkey = c_custkey and o_orderdate <= timestamp '1997-01-01' group by 1")
def _(s, d):
    o = table(s, d, "orders").where(F.col("o_orderdate") <= F.lit("1997-01-01").cast("timestamp_ntz"))
    last = o.groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.max_by("o_orderdate", "o_orderdate").alias("last_order"))
    return table(s, d, "customer").select("c_custkey").join(last, "c_custkey")


@query("topk_degree", O.graph("copurchase") + O.DEG + " select vid, degree from deg order by degree desc, vid limit 10")
def _(s, d):
    return copurchase(s, d).degrees().orderBy(F.desc("degree"), "vid").limit(10)


@query("topk_per_segment", O.graph("copurchase") + O.DEG + " select c_mktsegment, vid, degree from deg join customer on c_custkey = vid qualify row_number() over (partition by c_mktsegment order by degree desc, vid) <= 3")
def _(s, d):
    own = copurchase(s, d).degrees().join(table(s, d, "customer"), F.col("vid") == F.col("c_custkey"))
    by = Window.partitionBy("c_mktsegment").orderBy(F.desc("degree"), "vid")
    return own.withColumn("r", F.row_number().over(by)).where("r <= 3").select("c_mktsegment", "vid", "degree")


@query("window_running_degree", O.graph("copurchase") + O.DEG + " select vid, sum(degree) over (partition by vid % 10 order by vid rows unbounded preceding)::bigint as running, ntile(4) over (partition by vid % 10 order by degree desc, vid) as quarter, dense_rank() over (partition by vid % 10 order by degree) as dense, lag(degree) over (partition by vid % 10 order by vid) as before from deg")
def _(s, d):
    part = Window.partitionBy(F.col("vid") % 10)
    by = part.orderBy("vid")
    return copurchase(s, d).degrees().select(
        "vid",
        F.sum("degree").over(by.rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias("running"),
        F.ntile(4).over(part.orderBy(F.desc("degree"), "vid")).cast("long").alias("quarter"),
        F.dense_rank().over(part.orderBy("degree")).cast("long").alias("dense"),
        F.lag("degree").over(by).alias("before"),
    )


for _op, _sql in (("intersect", "intersect"), ("exceptAll", "except"), ("union", "union all")):
    query(f"{_sql.split()[0]}_edges", O.cut("copurchase", K) + f"select src, dst from e {_sql} select src, dst from pub")(
        lambda s, d, op=_op: (lambda p: getattr(p[0].edges, op)(p[4].edges))(published(s, d))
    )


@query("event_tumbling_daily", "select date_trunc('day', ts) as day, event_type, count(*) as n from events group by 1, 2")
def _(s, d):
    e = table(s, d, "events").withColumn("at", F.col("ts").cast("timestamp"))
    w = e.groupBy(F.window("at", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("day"), "event_type", "n")


@query("event_sliding", "select w as start, count(*) as n from (select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as w from events) group by 1")
def _(s, d):
    e = table(s, d, "events").withColumn("at", F.col("ts").cast("timestamp"))
    w = e.groupBy(F.window("at", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


@query("event_session", "with g as (select *, case when ts < lag(ts) over p + interval 30 minute then 0 else 1 end as fresh from events window p as (partition by user_id order by ts, event_id)), k as (select *, sum(fresh) over (partition by user_id order by ts, event_id rows unbounded preceding) as n_s from g) select user_id, min(ts) as start, count(*) as n from k group by user_id, n_s")
def _(s, d):
    e = table(s, d, "events").withColumn("at", F.col("ts").cast("timestamp"))
    w = e.groupBy(F.session_window("at", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return w.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("event_props_json", "select event_id, json_type(props) as kind, len(json_keys(props)) as n_keys from events")
def _(s, d):
    keys = F.size(F.json_object_keys("props"))
    return table(s, d, "events").select("event_id", F.when(keys >= 0, "OBJECT").alias("kind"), keys.cast("long").alias("n_keys"))


@query("edges_csv_roundtrip", O.graph("cosupply") + " select src, dst from e")
def _(s, d):
    from .model import shared_dir
    import uuid

    path = f"{shared_dir(s)}/csv-{uuid.uuid4().hex}"
    build.cosupply(s, d).edges.write.option("header", True).csv(path)
    return s.read.option("header", True).schema("src long, dst long").csv(path)


@query("edgelist_text_roundtrip", O.graph("cosupply") + " select src, dst from e")
def _(s, d):
    from .model import shared_dir
    from .sources import edgelist
    import uuid

    path = f"{shared_dir(s)}/edges-{uuid.uuid4().hex}"
    edgelist.write(build.cosupply(s, d).edges, path)
    return edgelist.read(s, path)


@query("edgelist_source", "select s_nationkey::bigint as src, s_suppkey + 100 as dst from supplier")
def _(s, d):
    """Suppliers and their nations, as the text of an option. The text comes to the driver whole, which is what the source is like."""
    from .sources import edgelist

    edgelist.register(s)
    pairs = table(s, d, "supplier").select(F.concat_ws("-", F.col("s_suppkey") + 100, "s_nationkey"))
    return s.read.format("edgelist").option("pairs", " ".join(r[0] for r in pairs.collect())).option("parts", "2").load()


@query("approx_distinct_users")
def _(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


# --- streaming --------------------------------------------------------------------------------------------------------


@query("stream_daily_counts", "select date_trunc('day', ts) as day, event_type, count(*) as n from events group by 1, 2")
def _(s, d):
    from .streaming import releases as st
    from .model import shared_dir
    import uuid

    name = f"daily_{uuid.uuid4().hex}"
    out = st.run(st.daily_counts(st.events(s, d, "events.parquet")), name, f"{shared_dir(s)}/{name}")
    return out.select(F.col("day").cast("timestamp_ntz").alias("day"), "event_type", "n")


@query("stream_release_publish", O.STREAM_RELEASES)
def _(s, d):
    from .streaming import releases as st
    from .model import shared_dir
    import uuid

    rows = []

    def publish_one(r: int, g: Graph) -> None:
        g = Graph(stage(g.vertices), stage(g.edges))
        p = release.publish(g, K, "single_vertex")
        edges = igraph.materialise(p.template, p.vm)
        bad = verify.k_isomorphic(p.vm, edges, K).agg(F.sum("violations")).first()[0]
        n_rows = release.compound(p.vm).count()
        c = p.cost.first()
        rows.append((r, c["n_v"], c["n_e"], n_rows, bad))

    st.publish_releases(s, d, f"{shared_dir(s)}/releases-{uuid.uuid4().hex}", publish_one, names="events.parquet")
    return s.createDataFrame(rows, "release int, n_v long, n_e long, n_rows long, violations long")


@query("stream_late_rows_dropped", "select timestamp '2024-01-10' as day, event_type, count(*) as n from events where date_trunc('day', ts) = timestamp '2024-01-10' group by 2")
def _(s, d):
    from .streaming import releases as st
    from .model import shared_dir
    import time
    import uuid

    path = f"{shared_dir(s)}/late-{uuid.uuid4().hex}"
    own = table(s, d, "events").select(*(F.col(c).cast(kind) for c, kind in (x.split() for x in st.EVENTS.split(", "))))
    day, third = F.dayofmonth("ts"), F.pmod("event_id", F.lit(3))
    # Events of the first day come nine days late, two files after the watermark moved.
    for part in ((day == 10) & (third == 0), (day == 10) & (third == 1), (day == 1) | (day == 10) & (third == 2), day == 20):
        own.where(F.to_date("ts").between("2024-01-01", "2024-01-31") & part).coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are taken in order of their times
    name = f"late_{uuid.uuid4().hex}"
    out = st.run(st.daily_counts(st.events(s, path, files_per_trigger=1)), name, f"{shared_dir(s)}/{name}", "append")
    return out.select(F.col("day").cast("timestamp_ntz").alias("day"), "event_type", "n")


@query("stream_retained_ids", O.CHURN + " select vid, min(release) as first_release, count(*) as n_releases from ids group by vid")
def _(s, d):
    from .streaming import releases as st
    from .model import shared_dir
    import uuid

    path = f"{shared_dir(s)}/ids-{uuid.uuid4().hex}"
    release.churn(customers(s, d)).write.parquet(path)
    stream = s.readStream.schema("release int, vid long").parquet(path)
    seen = f"{shared_dir(s)}/seen-{uuid.uuid4().hex}"
    query_ = (
        st.retained_ids(stream)
        .writeStream.foreachBatch(lambda b, i: b.write.mode("append").parquet(seen))
        .outputMode("update")
        .option("checkpointLocation", f"{seen}-state")
        .trigger(availableNow=True)
        .start()
    )
    query_.awaitTermination()
    return s.read.schema("vid long, first_release int, n_releases long").parquet(seen)


@query("exact_optimum_tiny", "with n as (select count(*)::int as n_lines from lineitem group by l_orderkey having count(*) <= 6) select 2 as k, n_lines, count(*) as n_orders, case n_lines when 1 then 0 when 3 then 0 when 5 then 0 else 1 end::bigint as gap, case n_lines when 1 then 0 when 3 then 2 when 5 then 2 else 1 end::bigint as edit_distance from n group by n_lines")
def _(s, d):
    """The optimum for orders of up to six lines, each line a vertex linked to the next, among six vertices."""

    def optimum(batches):
        for batch in batches:
            found = [exact.best(6, [(i, i + 1) for i in range(n - 1)], 2) for n in batch.column(0).to_pylist()]
            columns = [pa.array([2] * len(found), pa.int32()), batch.column(0), batch.column(1), *(pa.array([f[i] for f in found], pa.int64()) for i in (0, 1))]
            yield pa.RecordBatch.from_arrays(columns, names=["k", "n_lines", "n_orders", "gap", "edit_distance"])

    sizes = table(s, d, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).cast("int").alias("n_lines")).where("n_lines <= 6")
    return sizes.groupBy("n_lines").agg(F.count(F.lit(1)).alias("n_orders")).mapInArrow(optimum, "k int, n_lines int, n_orders long, gap long, edit_distance long")
