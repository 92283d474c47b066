"""SQL twins of the workloads: brute force over point pairs, for an engine that has lists and lambdas.

The apart depth is found by trying depths, keys by shifting padded coordinates, counts by grouping points.  Only
``level_cover``, for sets too large for point pairs, joins boxes as the engine does; tests hold it against ``cover``.
"""

from __future__ import annotations

PAD = 8


def key(prefix: str, depth: str, dims: int, bits: int) -> str:
    """A box key as text."""
    return "concat_ws(','," + ", ".join(f"((({prefix}x{j} << {PAD}) >> ({bits + PAD} - {depth})))" for j in range(dims)) + ")"


def key_list(prefix: str, depth: str, dims: int, bits: int) -> str:
    return "[" + ", ".join(f"({prefix}x{j} << {PAD}) >> ({bits + PAD} - {depth})" for j in range(dims)) + "]"


def kappa(dims: int, bits: int, a: str = "a.", b: str = "b.") -> str:
    gap = "greatest(" + ", ".join(f"abs((({a}x{j} * 2) >> ({bits + 1} - k)) - (({b}x{j} * 2) >> ({bits + 1} - k)))" for j in range(dims)) + ")"
    return f"list_min(list_filter(range(2, {bits + 2}), lambda k: {gap} > 1))"


def different(dims: int) -> str:
    return "(" + " or ".join(f"a.x{j} <> b.x{j}" for j in range(dims)) + ")"


def pair_table(points: str, dims: int, bits: int) -> str:
    """with-clauses p (points) and m (point pairs with kappa k)."""
    xs = lambda t: ", ".join(f"{t}.x{j} {t}x{j}" for j in range(dims))
    return f"p as ({points}), m as (select a.grp, a.pid apid, b.pid bpid, {xs('a')}, {xs('b')}, {kappa(dims, bits)} k from p a join p b on a.grp = b.grp and a.pid < b.pid and {different(dims)})"


def cover(points: str, dims: int, bits: int, sigma: int, counts: bool = True, grp: bool = False) -> str:
    """Rows (depth, kappa, a_key, b_key, a_n, b_n) of the cover."""
    la, lb = key_list("a", f"(k + {sigma})", dims, bits), key_list("b", f"(k + {sigma})", dims, bits)
    text = lambda c: f"array_to_string({c}, ',')"
    head = f"with {pair_table(points, dims, bits)}, c as (select distinct grp, k + {sigma} d, k, least({la}, {lb}) ak, greatest({la}, {lb}) bk from m)"
    lead = "c.grp, " if grp else ""
    if not counts:
        return f"{head} select {lead}cast(d as int) depth, cast(k as int) kappa, {text('ak')} a_key, {text('bk')} b_key from c"
    occ = f"o as (select grp, d, {key_list('', 'd', dims, bits)} kk, count(*) n from p, (select distinct d from c) group by 1, 2, 3)"
    return f"{head}, {occ} select {lead}cast(c.d as int) depth, cast(c.k as int) kappa, {text('ak')} a_key, {text('bk')} b_key, oa.n a_n, ob.n b_n from c join o oa on oa.grp = c.grp and oa.d = c.d and oa.kk = ak join o ob on ob.grp = c.grp and ob.d = c.d and ob.kk = bk"


def level_cover(points: str, dims: int, bits: int, sigma: int) -> str:
    """The cover by occupied boxes and their parents' neighbours, for sets too large for point pairs: (depth, kappa, a_key, b_key, a_n, b_n)."""
    each = lambda form: ", ".join(form.format(j=j) for j in range(dims))
    first = "case " + " ".join(f"when o{j} <> 0 then o{j}" for j in range(dims)) + " else 0 end"
    axes = " cross join ".join(f"(select unnest(range(-1, 2)) o{j})" for j in range(dims))
    gap = f"greatest({each('abs(a.y{j} - b.y{j})')})"
    la, lb = f"[{each('m.u{j}')}]", f"[{each('v.y{j}')}]"
    met = lambda t, s: f"{t}.grp = m.grp and {t}.t = m.k + {sigma} and " + " and ".join(f"{t}.z{j} = m.{s}{j}" for j in range(dims))
    return f"""with p as materialized ({points}),
        o as materialized (select grp, k, {each('(x{j} << ' + str(PAD) + ') >> (' + str(bits + PAD) + ' - k) y{j}')}, count(*) n from p, (select unnest(range(2, {bits + 2 + sigma})) k) group by grp, k, {each('y{j}')}),
        f as (select * from {axes} where {first} > 0),
        a as materialized (select grp, k, {each('y{j}')}, {each('(y{j} >> 1) + o{j} n{j}')} from o cross join f where k <= {bits + 1}),
        b as materialized (select grp, k, {each('y{j}')}, {each('y{j} >> 1 n{j}')} from o where k <= {bits + 1}),
        m as materialized (select a.grp, a.k, {each('a.y{j} a{j}')}, {each('b.y{j} b{j}')} from a join b using (grp, k, {each('n{j}')}) where {gap} > 1),
        w as materialized (select grp, k t, n, {each('y{j}')}, {each(f'y{{j}} >> {sigma} z{{j}}')} from o),
        h as materialized (select m.*, u.n un, {each('u.y{j} u{j}')} from m join w u on {met('u', 'a')})
        select cast(m.k + {sigma} as int) depth, cast(m.k as int) kappa, array_to_string(least({la}, {lb}), ',') a_key, array_to_string(greatest({la}, {lb}), ',') b_key,
        case when {la} < {lb} then m.un else v.n end a_n, case when {la} < {lb} then v.n else m.un end b_n
        from h m join w v on {met('v', 'b')}"""


def new_pairs(points: str, probes: str, dims: int, bits: int, s_sigma: list[tuple[float, int]]) -> str:
    """(s, pid, new_pairs) of leave-one-out insertions; ``probes`` is a query of ids (pid) over p."""
    shared = f"list_max(list_filter(range(0, {bits + 1}), lambda k: " + " and ".join(f"(a.x{j} >> ({bits} - k)) = (b.x{j} >> ({bits} - k))" for j in range(dims)) + "))"
    sweep = " union all ".join(f"select cast({s} as double) s, {g} g" for s, g in s_sigma)
    xs = ", ".join(f"b.x{j} bx{j}" for j in range(dims))
    return f"""with p as ({points}), q as ({probes}), m as (select a.pid, {xs}, {kappa(dims, bits)} k, {shared} h from p a join q on a.pid = q.pid join p b on a.grp = b.grp and a.pid <> b.pid),
        d as (select pid, max(h) h from m group by pid), s as ({sweep}), t as (select distinct s.s, m.pid, m.k + s.g t, {key('b', '(m.k + s.g)', dims, bits)} c from m join d on m.pid = d.pid, s where m.k is not null and m.k + s.g > d.h)
        select s, pid, count(*) new_pairs from t group by s, pid"""


def distance(a: str, b: str, dims: int, norm: str = "inf") -> str:
    gaps = [f"({a}x{j} - {b}x{j})" for j in range(dims)]
    return f"cast(greatest({', '.join(f'abs{g}' for g in gaps)}) as double)" if norm == "inf" else f"sqrt(cast({' + '.join(f'{g} * {g}' for g in gaps)} as double))"


def rep_pairs(points: str, dims: int, bits: int, sigma: int, norm: str = "inf") -> str:
    """with-clauses up to r: pairs over different points with counts, representatives and their distance (d, ak, bk, an, bn, ar, br, dist)."""
    xs = ", ".join(f"x{j}" for j in range(dims))
    la, lb = key_list("a", f"(k + {sigma})", dims, bits), key_list("b", f"(k + {sigma})", dims, bits)
    one = f"select '' grp, min(pid) pid, {xs} from ({points}) group by {xs}"
    return f"""{pair_table(one, dims, bits)}, c as (select distinct k + {sigma} d, least({la}, {lb}) ak, greatest({la}, {lb}) bk from m),
        o as (select d, {key_list('', 'd', dims, bits)} kk, count(*) n, min(pid) rep from p, (select distinct d from c) group by 1, 2),
        r as (select c.*, oa.n an, ob.n bn, oa.rep ar, ob.rep br, {distance('a.', 'b.', dims, norm)} dist from c join o oa on oa.d = c.d and oa.kk = ak join o ob on ob.d = c.d and ob.kk = bk join p a on a.pid = oa.rep join p b on b.pid = ob.rep)"""


def owner(prefix: str, dims: int, bits: int) -> str:
    """Text of the node of a set of points with least and largest coordinates l0, h0, ...: the deepest box around them, or their one point."""
    same = " and ".join(f"{prefix}l{j} = {prefix}h{j}" for j in range(dims))
    shared = " and ".join(f"({prefix}l{j} >> ({bits} - d)) = ({prefix}h{j} >> ({bits} - d))" for j in range(dims))
    deepest = f"list_max(list_filter(range(0, {bits + 1}), lambda d: {shared}))"
    key_of = "concat_ws(','," + ", ".join(f"{prefix}l{j} >> ({bits} - {deepest})" for j in range(dims)) + ")"
    return f"case when {same} then concat('p:', concat_ws(',', {', '.join(f'{prefix}l{j}' for j in range(dims))})) else concat({deepest}, ':', {key_of}) end"


def box_owners(points: str, boxes: str, dims: int, bits: int) -> str:
    """(depth, k, node, l0, h0, ...): the node of each box of ``boxes`` (depth, k as text)."""
    ends = ", ".join(f"min(x{j}) l{j}, max(x{j}) h{j}" for j in range(dims))
    return f"""select depth, k, {owner('', dims, bits)} node, {', '.join(f'l{j}, h{j}' for j in range(dims))} from (select s.depth, s.k, {ends} from (select distinct depth, k from ({boxes})) s
        join (select depth, {key('', 'depth', dims, bits)} k, p.* from ({points}) p, (select distinct depth from ({boxes}))) e on e.depth = s.depth and e.k = s.k group by s.depth, s.k)"""


def standard(points: str, dims: int, bits: int, s: float, leaf_depth: int) -> str:
    """(u_id, v_id, u_depth, v_depth) of the usual cover, by recursion over node pairs."""
    each = lambda form, by=", ": by.join(form.format(j=j) for j in range(dims))
    gap = f"greatest(0, {each('b.c{j} - a.c{j} - a.side, a.c{j} - b.c{j} - b.side')})"
    return f"""with recursive p as (select distinct {each('x{j}')} from ({points})), b as (select distinct k, {each('x{j} >> (' + str(bits) + ' - k) y{j}')} from p, (select unnest(range(1, {bits + 1})) k)),
        i as (select k - 1 depth, {each('y{j} >> 1 y{j}')} from b group by all having count(*) > 1),
        n as (select concat(depth, ':', concat_ws(',', {each('y{j}')})) id, depth, {each('y{j} << (' + str(bits) + ' - depth) c{j}')}, (1::bigint << ({bits} - depth)) side from i union all select concat('p:', concat_ws(',', {each('x{j}')})), {leaf_depth}, {each('x{j}')}, 0 from p),
        w as materialized (select n.id, any_value(n.depth) depth, any_value(n.side) side, {each('any_value(n.c{j}) c{j}')}, arg_max(concat(i.depth, ':', concat_ws(',', {each('i.y{j}')})), i.depth) filter (i.depth is not null) up
            from n left join i on i.depth < least(n.depth, {bits}) and {each('(n.c{j} >> (' + str(bits) + ' - i.depth)) = i.y{j}', ' and ')} group by n.id),
        h as materialized (select id, id child, false deeper from w union all select up, id, true from w where up is not null),
        t as (select id u, id v, depth du, depth dv, false far from w where up is null union all
            select a.id, b.id, a.depth, b.depth, a.id <> b.id and {gap} * 2 >= {s} * greatest(a.side, b.side)
            from t join h x on x.id = t.u and x.deeper = (du <= dv) join h y on y.id = t.v and y.deeper = (u = v or du > dv) join w a on a.id = x.child join w b on b.id = y.child where not far and (u <> v or a.id <= b.id))
        select u u_id, v v_id, cast(du as int) u_depth, cast(dv as int) v_depth from t where far"""


def least_tree(edges: str) -> str:
    """(src, dst, w) of the least spanning forest of ``edges`` (src, dst, w): edges in order, each kept where it joins two parts."""
    return f"""with recursive g as (select distinct src, dst, w from ({edges})), v as (select node, row_number() over (order by node) i from (select src node from g union select dst from g)),
        s as materialized (select row_number() over (order by w, src, dst) i, src, dst, w, a.i a, b.i b from g join v a on a.node = src join v b on b.node = dst),
        t as (select cast(0 as bigint) i, (select list(i order by i) from v) part, false taken union all
            select s.i, case when part[a] = part[b] then part else list_transform(part, lambda q: case when q = part[a] then part[b] else q end) end, part[a] <> part[b] from t join s on s.i = t.i + 1)
        select src, dst, w from t join s on s.i = t.i where taken"""
