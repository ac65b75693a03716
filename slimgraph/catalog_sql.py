"""DuckDB statements for the engine's queries, written independently of its plans: plain one-edge joins, no doubling."""

from __future__ import annotations

from .sources.build import FIXTURES


def graph_ctes(name: str, *args) -> str:
    v, e = FIXTURES[name].sql(*args)
    return f"""v as ({v}), e0 as ({e}), e as (select distinct gid, least(src, dst) as src, greatest(src, dst) as dst from e0 where src <> dst),
        arcs as (select e.gid, e.src, e.dst, a.label as sl, b.label as dl from e join v a on a.gid = e.gid and a.vid = e.src join v b on b.gid = e.gid and b.vid = e.dst
            union all select e.gid, e.dst, e.src, b.label, a.label from e join v a on a.gid = e.gid and a.vid = e.src join v b on b.gid = e.gid and b.vid = e.dst)"""


def path_ctes(length: int) -> str:
    parts = ["q1 as (select gid, [src, dst] as vids, [sl, dl] as labs from arcs)"]
    for k in range(2, length + 1):
        parts.append(f"q{k} as (select q.gid, list_append(vids, dst) as vids, list_append(labs, dl) as labs from q{k - 1} q join arcs a on a.gid = q.gid and a.src = q.vids[{k}] where not list_contains(vids, dst))")
    parts += [f"p{k} as (select * from q{k} where labs < list_reverse(labs) or (labs = list_reverse(labs) and vids[1] < vids[{k + 1}]))" for k in range(1, length + 1)]
    return ", ".join(parts)


def edges(name: str, *args) -> str:
    return f"with {graph_ctes(name, *args)} select gid, src, dst, sl as src_label, dl as dst_label from arcs where src < dst"


def stats(name: str) -> str:
    return f"""with {graph_ctes(name)}, d as (select gid, src, count(*) as d from arcs group by 1, 2)
        select (select count(distinct gid) from v) as graphs, (select count(*) from v) as n_vertices, (select count(*) from e) as n_edges, (select count(distinct label) from v) as n_labels,
            round(2.0 * (select count(*) from e) / (select count(*) from v), 6) as mean_degree, (select max(d) from d) as max_degree"""


def summary(name: str, length: int, *args) -> str:
    return f"""with {graph_ctes(name, *args)}, {path_ctes(length)},
        c as (select labs, count(*) as embeddings, count(distinct gid) as transactions from p{length} group by 1),
        i as (select labs, gid, case when labs = list_reverse(labs) then least(i, {length + 2} - i) else i end as pos, vids[i] as vid from (select *, unnest(range(1, {length + 2})) as i from p{length})),
        m as (select labs, min(n) as min_image from (select labs, pos, count(distinct (gid, vid)) as n from i group by 1, 2) group by 1)
        select array_to_string(c.labs, ' ') as code, embeddings, transactions, min_image from c join m using (labs)"""


def support(name: str, length: int, kind: str, sigma: int) -> str:
    return f"select code, {kind} as support from ({summary(name, length)}) where {kind} >= {sigma}"


def family(name: str, lengths: list[int], kind: str, sigma: int) -> str:
    return " union all ".join(f"select {n} as len, code, support from ({support(name, n, kind, sigma)})" for n in lengths)


def tree_paths(name: str) -> str:
    """All simple paths of tree-shaped graphs, in both directions; single vertices, too."""
    return f"""with recursive {graph_ctes(name)},
        t(gid, vids, labs) as (select gid, [vid], [label] from v union all select t.gid, list_append(vids, dst), list_append(labs, dl) from t join arcs a on a.gid = t.gid and a.src = t.vids[len(t.vids)] where not list_contains(vids, dst)),
        far as (select gid, max(len(vids)) as m from t group by 1),
        canon as (select t.gid, m - 1 as diameter, min(struct_pack(l := labs, i := vids)) as p from t join far on far.gid = t.gid and len(vids) = m group by 1, 2)"""


def diameters(name: str) -> str:
    return f"{tree_paths(name)} select gid, diameter::int as diameter from canon"


def canonical(name: str) -> str:
    return f"{tree_paths(name)} select gid, diameter::int as diameter, array_to_string(p.l, ' ') as labels, array_to_string(p.i, ' ') as vids from canon"


def levels(name: str) -> str:
    return f"{tree_paths(name)} select t.gid, t.vids[1] as vid, min(len(t.vids) - 1)::int as level from t join canon c on c.gid = t.gid and list_contains(c.p.i, t.vids[len(t.vids)]) group by 1, 2"


def skinny(name: str, delta: int) -> str:
    return f"select gid, diameter, width, width <= {delta} as skinny from (select gid, max(level)::int as width from ({levels(name)}) group by 1) join ({diameters(name)}) using (gid)"


def twigs(name: str, length: int, sigma: int) -> str:
    """Caterpillars of a backbone and up to two leaves on tree-shaped graphs, that keep it smallest; transactions as support."""
    n = length + 1
    own = "least(labs, list_reverse(labs))"
    less = lambda seq: f"least({seq}, list_reverse({seq})) < {own}"
    swap_a = lambda x: f"list_prepend({x}, labs[2:{n}])"
    swap_b = lambda y: f"list_append(labs[1:{length}], {y})"
    both = lambda x, y: f"list_append(list_prepend({x}, labs[2:{length}]), {y})"
    one_bad = lambda t: f"(({t}.pos = 1 and {less(swap_a(t + '.lab'))}) or ({t}.pos = {length - 1} and {less(swap_b(t + '.lab'))}))"
    pair_bad = lambda s, t: f"({s}.pos = 1 and {t}.pos = {length - 1} and {less(both(s + '.lab', t + '.lab'))})"
    text = lambda ts: f"array_to_string(labs, ' ') || '|' || array_to_string(list_sort([{ts}]), ' ')"
    leaf = lambda t: f"lpad({t}.pos::varchar, 2, '0') || ':' || {t}.lab"
    return f"""with {graph_ctes(name)}, {path_ctes(length)},
        b as (select row_number() over () as id, * from q{length} where labs <= list_reverse(labs)),
        w as (select b.id, i - 1 as pos, a.dst, a.dl as lab from (select *, unnest(range(1, {n + 1})) as i from b) b join arcs a on a.gid = b.gid and a.src = b.vids[i] where not list_contains(b.vids, a.dst) and i > 1 and i < {n}),
        zero as (select gid, labs, array_to_string(labs, ' ') || '|' as code from b),
        one as (select gid, labs, {text(leaf('s'))} as code from b join w s on s.id = b.id where not {one_bad('s')}),
        two as (select gid, labs, {text(leaf('s') + ', ' + leaf('t'))} as code from b join w s on s.id = b.id join w t on t.id = b.id and s.dst < t.dst
            where not ({one_bad('s')} or {one_bad('t')} or {pair_bad('s', 't')} or {pair_bad('t', 's')})),
        every as (select * from zero union all select * from one union all select * from two),
        turned as (select gid, code, labs, split_part(code, '|', 2) as tw from every),
        named as (select gid, case when labs = list_reverse(labs) then least(code, array_to_string(labs, ' ') || '|' || array_to_string(list_sort(list_transform(list_filter(string_split(tw, ' '), lambda x: x <> ''), lambda x: lpad(({length} - split_part(x, ':', 1)::int)::varchar, 2, '0') || ':' || split_part(x, ':', 2))), ' ')) else code end as code from turned)
        select code, count(distinct gid) as support from named group by 1 having count(distinct gid) >= {sigma}"""
