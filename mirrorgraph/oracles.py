"""DuckDB SQL that states the queries anew, as common table expressions to put together."""

from __future__ import annotations

VERTICES = {
    "copurchase": "select c_custkey as vid from customer",
    "coline": "select p_partkey as vid from part",
    "cosupply": "select s_suppkey as vid from supplier",
}
EDGES = {
    "copurchase": """select distinct a.c as src, b.c as dst from
      (select distinct l_partkey as p, date_trunc('week', o_orderdate) as w, o_custkey as c from orders join lineitem on l_orderkey = o_orderkey) a join
      (select distinct l_partkey as p, date_trunc('week', o_orderdate) as w, o_custkey as c from orders join lineitem on l_orderkey = o_orderkey) b
      on a.p = b.p and a.w = b.w and a.c < b.c""",
    "coline": """select distinct least(a.l_partkey, b.l_partkey) as src, greatest(a.l_partkey, b.l_partkey) as dst from lineitem a join lineitem b
      on a.l_orderkey = b.l_orderkey and b.l_linenumber = a.l_linenumber + 1
      where a.l_quantity >= 36 and b.l_quantity >= 36 and a.l_partkey <> b.l_partkey""",
    "cosupply": """select distinct a.l_suppkey as src, b.l_suppkey as dst from lineitem a join lineitem b
      on a.l_orderkey = b.l_orderkey and a.l_suppkey < b.l_suppkey where a.l_quantity >= 48 and b.l_quantity >= 48""",
}


def graph(name: str, recursive: bool = False) -> str:
    """v(vid), e(src, dst)."""
    return f"with {'recursive ' * recursive}v as ({VERTICES[name]}), e as ({EDGES[name]})"


ADJ = ", adj as (select src as vid, dst as nbr from e union all select dst, src from e)"
DEG = """, deg as (select v.vid, count(x.vid) as degree from v left join
  (select src as vid from e union all select dst from e) x on x.vid = v.vid group by v.vid)"""
PUBADJ = ", padj as (select src as vid, dst as nbr from pub union all select dst, src from pub)"
REACH = """, sym as (select src as a, dst as b from e union select dst, src from e),
  reach(vid, seen) as (select vid, vid from v union select r.vid, s.b from reach r join sym s on s.a = r.seen)"""
_MINUTES = """(select distinct least(datediff('day', date '2024-01-01', ts::date) // 3, 9)::int as release, event_type, date_trunc('minute', ts) as m, user_id from events)"""
COEVENT_RELEASES = f"""with ce as (select distinct a.release, a.user_id as src, b.user_id as dst from {_MINUTES} a join {_MINUTES} b
  on a.release = b.release and a.event_type = b.event_type and a.m = b.m and a.user_id < b.user_id)"""
COEVENT_PAIRS = """with mi as (select distinct event_type, date_trunc('minute', ts) as m, user_id from events),
  cp as (select a.user_id as src, b.user_id as dst from mi a join mi b on a.event_type = b.event_type and a.m = b.m and a.user_id < b.user_id)"""
STREAM_RELEASES = """with ev as (select datediff('day', date '2024-01-01', ts::date) // 3 as r, event_type, date_trunc('minute', ts) as m, user_id from events),
  closed as (select distinct r from ev where date '2024-01-01' + ((r + 1) * 3)::int <= (select max(ts) from events)),
  d as (select distinct * from ev where r in (from closed)),
  p as (select distinct a.r, a.user_id as src, b.user_id as dst from d a join d b on a.r = b.r and a.event_type = b.event_type and a.m = b.m and a.user_id < b.user_id),
  n_e as (select r, count(*) as n from p group by 1)
  select r::int as release, count(distinct user_id) as n_v, coalesce(any_value(n), 0) as n_e, ceil(count(distinct user_id) / 5)::bigint as n_rows, 0::bigint as violations
  from d left join n_e using (r) group by r"""
KCORE2 = (
    graph("copurchase", True)
    + """, s0 as (select src as a, dst as b from e union select dst, src from e),
  p(step, a, b) as (
    select 0, a, b from s0 union all
    select * from (
      with d as (select a, b, step, count(*) over (partition by a) as da, count(*) over (partition by b) as db from p)
      select step + 1, a, b from d where da >= 2 and db >= 2 and step < 40))
  select distinct a as vid from p where step = 40"""
)


def neighbourhood(d: int) -> str:
    hops = "select 7 as vid"
    for _ in range(d):
        hops = f"select vid from ({hops}) union select nbr from adj where vid in ({hops})"
    return graph("copurchase") + ADJ + f", n as ({hops}) select src, dst from e where src in (from n) and dst in (from n)"


def mapped(name: str, k: int, order: str = "degree desc, vid") -> str:
    """vm(row, col, vid), tagged edges tg, slot groups sg, for the placement of single vertices."""
    return (
        graph(name)
        + DEG
        + f""", cells as (select vid, degree, false as pad from deg union all
    select -i as vid, 0, true from range(1, {k}) t(i) where i <= (-(select count(*) from v)) % {k} + {k} and i <= ({k} - (select count(*) from v) % {k}) % {k}),
  rk as (select vid, row_number() over (order by pad, {order}) - 1 as r from cells),
  vm as (select r // {k} as row, (r % {k})::int as col, vid from rk),
  tg as (select a.col = b.col as inside, least(a.row, b.row) as row_lo, greatest(a.row, b.row) as row_hi from e join vm a on a.vid = src join vm b on b.vid = dst),
  sg as (select row_lo, row_hi, count(*)::int as present, ({k} - count(*))::int as missing from tg where inside group by 1, 2)"""
    )


def cut(name: str, k: int, objective: str = "balanced", more: str = "", order: str = "degree desc, vid") -> str:
    """Adds kept groups, published edges pub(col, row_lo, row_hi, src, dst, is_added) and the account. The balanced cut
    is found by trying every number of groups."""
    if objective == "balanced":
        best = """select x from (
      select n.x, abs(k.k * n.x - s.m) as gap, (select coalesce(sum(missing), 0) from o where r <= n.x) - (select coalesce(sum(present), 0) from o where r <= n.x) as ed
      from (select 0 as x union all select r from o) n, s, k) order by gap, ed, x limit 1"""
    else:
        best = {"edit_only": f"select count(*) as x from o where 2 * missing < {k}", "add_all": "select count(*) as x from o", "delete_all": "select 0 as x"}[objective]
    return (
        mapped(name, k, order)
        + f""", k as (select {k} as k), s as (select count(*) as m from e),
  o as (select *, row_number() over (order by missing, row_lo, row_hi) as r from sg),
  best as ({best}),
  kept as (select row_lo, row_hi from o, best where r <= x),
  pub as (select a.col, row_lo, row_hi, least(a.vid, b.vid) as src, greatest(a.vid, b.vid) as dst,
      (least(a.vid, b.vid), greatest(a.vid, b.vid)) not in (select (src, dst) from e) as is_added
    from kept join vm a on a.row = row_lo join vm b on b.row = row_hi and b.col = a.col),
  account as (select n_v, n_e, n_e_pub, added, dropped_inside, crossing, edge_gap, added + dropped_inside + crossing as edit_distance, k, kept_groups, slot_groups, sum_missing
    from (select (select count(*) from v) as n_v, s.m as n_e, {k} * x as n_e_pub,
      (select coalesce(sum(missing), 0) from o where r <= x)::bigint as added, (select coalesce(sum(present), 0) from o where r > x)::bigint as dropped_inside,
      (select count(*) from tg where not inside) as crossing, {k} * x - s.m as edge_gap,
      {k} as k, x as kept_groups, (select count(*) from sg) as slot_groups,
      (select coalesce(sum(missing), 0) from sg)::bigint as sum_missing
    from best, s)){more}
"""
    )


def all_costs() -> str:
    parts = [
        f"select '{g}' as graph, {k} as k, n_e, n_e_pub, abs(edge_gap)::bigint as edge_gap, edit_distance from ({cut(g, k)} select * from account)"
        for g in ("copurchase", "coline", "cosupply")
        for k in (2, 5, 10)
    ]
    return "with costs as (" + " union all ".join(parts) + ")"


def pick_best() -> str:
    parts = [f"select abs(edge_gap)::bigint as edge_gap, edit_distance, '{n}' as method from ({cut('copurchase', 5, order=o)} select * from account)" for n, o in (("degree", "degree desc, vid"), ("id", "vid"))]
    return " union all ".join(parts) + " order by edge_gap, edit_distance, method limit 1"


# Three edges: connected if each meets another; named by the sorted degrees of their ends.
CLASSES3 = (
    graph("copurchase")
    + """, ee as (select src, dst, [src, dst] as ends from e),
  two as (select x.src as s1, x.dst as d1, y.src as s2, y.dst as d2, list_distinct(x.ends || y.ends) as ends from ee x
    join (select src as v, * from ee union all select dst as v, * from ee) y on y.v in (x.src, x.dst) and (x.src, x.dst) < (y.src, y.dst)),
  tri as (select distinct list_sort([(s1, d1), (s2, d2), (z.src, z.dst)]) as es from
    (select unnest(ends) as v, s1, d1, s2, d2 from two) t join (select src as v, src, dst from e union all select dst as v, src, dst from e) z on z.v = t.v
    where (z.src, z.dst) <> (s1, d1) and (z.src, z.dst) <> (s2, d2)),
  parts as (select es, unnest(flatten([[x[1], x[2]] for x in es])) as v from tri),
  per as (select es, v, count(*) as n from parts group by 1, 2),
  c as (select string_agg(n::varchar, '' order by n) as code, es[1][1] || '-' || es[1][2] as a, es[2][1] || '-' || es[2][2] as b, es[3][1] || '-' || es[3][2] as c from per group by es)"""
)
FREQ = CLASSES3 + """ select 1 as size, count(*) as n from e union all
  select 2, count(*) from (select v, count(*) as d from (select src as v from e union all select dst from e) group by 1) x, range(1, x.d) r(i), range(0, r.i) q(j) union all
  select 3, count(*) from c"""
COVER = (
    graph("copurchase", True)
    + REACH
    + """, root as (select vid, min(seen) as root from reach group by 1),
  t as (select root, count(*) as n, min(src) as least from e join root on vid = src group by 1)
  select n::int as n_e, least from t where n < 4"""
)


def groups(vertices: str, k: int) -> str:
    return f"""with v as ({vertices}), rk as (select vid, row_number() over (order by md5('0:' || vid), vid) - 1 as r from v),
  grp as (select vid, least(r // {k}, greatest((select count(*) from v) // {k} - 1, 0)) as group_id from rk)"""


def screened(column: str) -> str:
    from .operators.payload import RULES

    for pattern, mark in RULES:
        column = f"regexp_replace({column}, '{pattern}', '{mark}', 'g')"
    return column


CANDIDATES = {
    "edge": "select vid from deg where degree >= 1",
    "wedge": "select vid from deg where degree >= 2",
    "star3": "select vid from deg where degree >= 3",
    "triangle": "select distinct a.vid from adj a join adj b on b.vid = a.nbr join adj c on c.vid = b.nbr and c.nbr = a.vid",
}
REIDENTIFY = """, pd as (select vid, count(*) as degree from padj group by 1),
  r as (select 'before' as stage, p.name as probe, (select count(*) from deg where degree >= p.d) as n_candidates from (values ('edge', 1), ('wedge', 2), ('star3', 3)) p(name, d)
    union all select 'after', p.name, (select count(*) from pd where degree >= p.d) from (values ('edge', 1), ('wedge', 2), ('star3', 3)) p(name, d))
  select stage, probe, n_candidates, case when n_candidates > 0 then round(1 / n_candidates, 6) end as probability from r"""
_LINK = """, ca as (select distinct a.vid from padj a join padj b on b.vid = a.nbr join padj c on c.vid = b.nbr and c.nbr = a.vid), cb as (select distinct vid from padj),
  d1 as (select distinct ca.vid as a, nbr as b from ca join padj on padj.vid = ca.vid),
  d2 as (select distinct d1.a, nbr as b from d1 join padj on padj.vid = d1.b where nbr <> d1.a and (d1.a, nbr) not in (select (a, b) from d1)),
  n as (select (select count(*) from ca) * (select count(*) from cb) - (select count(*) from ca where vid in (from cb)) as pairs)"""


def linkage(length: int) -> str:
    return _LINK + f""" select pairs, (select count(*) from d{length} where b in (from cb)) as linked,
  case when pairs > 0 then round((select count(*) from d{length} where b in (from cb)) / pairs, 6) end as probability from n"""


SECURITY = _LINK + """, r as (select 'content a' as part, (select case when count(*) > 0 then 1 / count(*) end from ca) as p union all
  select 'content b', (select case when count(*) > 0 then 1 / count(*) end from cb) union all
  select 'linkage', case when pairs > 0 then (select count(*) from d1 where b in (from cb)) / pairs end from n)
  select part, round(p, 6) as probability, coalesce(p <= 0.2::double + 1e-12, true) as secure from r"""

CHURN = """with v as (select c_custkey as vid from customer), n as (select count(*) // 10 as each from v),
  rk as (select vid, row_number() over (order by md5('0:' || vid), vid) - 1 as r from v),
  ids as (select t.release::int as release, vid from rk, n, range(1, 11) t(release) where t.release < r // each + 2
    union all select t.release::int, -i - 1 from n, range(0, 9 * each) g(i), range(1, 11) t(release) where t.release >= i // each + 2)"""
RETAINED = """, f as (select vid, min(release) as first from ids group by 1),
  k as (select t.release::int as release, f.vid from f, range(1, 11) t(release) where t.release >= first),
  j as (select k.release, count(i.vid) as active, count(*) - count(i.vid) as phantom from k left join ids i on i.release = k.release and i.vid = k.vid group by 1)
  select release, active, phantom, round(phantom / (active + phantom), 6) as share from j"""


def _random() -> str:
    """The random graph, with draws enough in any case that the query itself would use."""
    number = "('0x' || substr(md5('0:{}:' || i), 1, 12))::bigint % (select count(*) from v)"
    return f""", rv as (select vid, row_number() over (order by vid) - 1 as r from v), m as (select count(*) as m from e),
  dr as (select i, {number.format("a")} as p, {number.format("b")} as q from m, range(0, m.m + m.m // 2 + 64) t(i)),
  dp as (select least(p, q) as x, greatest(p, q) as y, min(i) as i from dr where p <> q group by 1, 2 order by i limit (select m from m)),
  ge as (select least(a.vid, b.vid) as src, greatest(a.vid, b.vid) as dst from dp join rv a on a.r = x join rv b on b.r = y), gv as (select vid from v)"""


def version(name: str, k: int, recursive: bool = False) -> str:
    """gv(vid), ge(src, dst): the original, the published or the random graph."""
    if name == "published":
        return cut("copurchase", k).replace("with ", "with recursive " if recursive else "with ", 1) + ", gv as (select vid from vm), ge as (select src, dst from pub)"
    head = graph("copurchase", recursive)
    return head + (_random() if name == "random" else ", gv as (select vid from v), ge as (select src, dst from e)")


_GDEG = """, gdeg as (select gv.vid, count(x.vid) as degree from gv left join (select src as vid from ge union all select dst from ge) x on x.vid = gv.vid group by 1)"""
DEGREE_DIST = _GDEG + " select degree::double as value, count(*) as n, round(count(*) / (select count(*) from gv), 6) as frac from gdeg group by 1"
CLUSTERING = (
    _GDEG
    + """, tr as (select a.src as x, a.dst as y, b.dst as z from ge a join ge b on a.dst = b.src join ge c on c.src = a.src and c.dst = b.dst),
  tv as (select vid, count(*) as t from (select unnest([x, y, z]) as vid from tr) group by 1),
  cv as (select round(case when degree < 2 then 0 else 2.0::double * coalesce(t, 0) / (degree * (degree - 1)) end, 2) as value from gdeg left join tv using (vid))
  select value, count(*) as n, round(count(*) / (select count(*) from gv), 6) as frac from cv group by 1"""
)
PATHS = """, pr as (select vid, row_number() over (order by md5('0:' || vid), vid) - 1 as r from gv qualify r < 1000),
  pa as (select x.vid as a, y.vid as b from pr x join pr y on x.r % 2 = 0 and y.r = x.r + 1),
  gadj as (select src as vid, dst as nbr from ge union all select dst, src from ge),
  bfs(a, v, d) using key (a, v) as (select distinct a, a, 0 from pa union
    select bfs.a, nbr, d + 1 from bfs join gadj on gadj.vid = bfs.v where not exists (select 1 from recurring.bfs r where r.a = bfs.a and r.v = gadj.nbr)),
  l as (select coalesce(d, -1)::double as value from pa left join bfs on bfs.a = pa.a and bfs.v = pa.b)
  select value, count(*) as n, round(count(*) / (select count(*) from pa), 6) as frac from l group by 1"""


def distances(versions: dict[str, str], column: str = "version") -> str:
    """Distances of degree distributions from the original's; versions: label -> gv and ge as tables, up to the histogram."""
    hist = lambda head: f"({head}{_GDEG} select degree::double as value, count(*) / (select count(*) from gv) as frac from gdeg group by 1)"
    parts = []
    for label, head in versions.items():
        parts.append(f"""select {label} as {column}, round(sum(abs(fa - fb)) / 2, 6) as l1_half, round(max(abs(d)), 6) as ks, round(sum(abs(d) * coalesce(step, 0)), 6) as wasserstein from (
      select *, sum(fa) over w - sum(fb) over w as d, lead(value) over (order by value) - value as step from (
        select coalesce(a.value, b.value) as value, coalesce(a.frac, 0) as fa, coalesce(b.frac, 0) as fb from {hist(version("original", 5))} a full join {hist(head)} b on a.value = b.value)
      window w as (order by value rows unbounded preceding))""")
    return " union all ".join(parts)


DISTANCES = distances({f"'{v}'": version(v, 5) for v in ("published", "random")})
UTILITY_BY_K = distances({str(k): version("published", k) for k in (5, 10, 15, 20)}, "k")

#: Users of the events, and the edges of one release.
for _r in range(10):
    VERTICES[f"coevent{_r}"] = "select distinct user_id as vid from events where user_id is not null"
    EDGES[f"coevent{_r}"] = f"""select distinct a.user_id as src, b.user_id as dst from {_MINUTES} a join {_MINUTES} b
      on a.release = {_r} and b.release = {_r} and a.event_type = b.event_type and a.m = b.m and a.user_id < b.user_id"""
RELEASE_COSTS = " union all ".join(f"select {r}::int as release, * from ({cut(f'coevent{r}', 5)} select * from account)" for r in range(10))
KNN = """with u as (select vec_id, list_transform(embedding, lambda x: x::double) as e from embeddings where embedding is not null),
  p as (select a.vec_id as a, b.vec_id as b, row_number() over (partition by a.vec_id order by list_cosine_similarity(a.e, b.e) desc, b.vec_id) as r from u a join u b on a.vec_id <> b.vec_id)
  select distinct least(a, b) as src, greatest(a, b) as dst from p where r <= 3"""
#: The largest components of the publication; those on the same rows of the mapping are copies of each other.
LARGEST = (
    cut("copurchase", 5).replace("with ", "with recursive ", 1)
    + """, psym as (select src as a, dst as b from pub union select dst, src from pub),
  preach(vid, seen) as (select vid, vid from vm union select r.vid, s.b from preach r join psym s on s.a = r.seen),
  roots as (select vid, min(seen) as root from preach group by 1),
  sizes as (select root, count(*) as n, list_sort(list(row)) as rows from roots join vm using (vid) group by 1),
  top as (select * from sizes where n = (select max(n) from sizes)),
  same as (select count(*) as c from top group by rows)
  select max(n) as size, count(*) as n_components, (select max(c) from same) as n_isomorphic, 1 / (select max(c) from same) as bound, (select max(c) from same) >= 5 as enough from top"""
)
INTERSECTION = COEVENT_RELEASES + """, sym as (select release, src as vid, dst as nbr from ce union all select release, dst, src from ce),
  c as (select release, vid from sym where release < 3 group by 1, 2 having count(*) >= 1),
  s as (select vid from c group by 1 having count(distinct release) = 3)
  select 'simple' as ids, count(*) as n from s union all select 'compound', 5 * count(*) from s"""
