"""SQL of the registered queries, for an engine with integer division ``//`` and recursive CTEs."""

from __future__ import annotations

HEX = "('0x' || substr(md5({0}), 1, 15))::bigint"

EDGES = {
    "part_chain": """select src, dst, sum(q)::bigint as w from (select l_partkey as src, lead(l_partkey) over w as dst, lead(l_quantity) over w as q from lineitem
        window w as (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice)) where dst is not null and src <> dst group by src, dst""",
    "supply_web": """select distinct src::bigint as src, dst::bigint as dst, 1::bigint as w from (select o_custkey as src, l_partkey + 2000000 as dst from lineitem join orders on l_orderkey = o_orderkey
        union all select l_partkey + 2000000, l_suppkey + 4000000 from lineitem union all select s_suppkey + 4000000, s_nationkey + 5000000 from supplier
        union all select n_nationkey + 5000000, n_regionkey + 6000000 from nation)""",
    "user_relay": """select src, dst, count(*) as w from (select user_id as src, lead(user_id) over (order by ts, event_id) as dst from events)
        where dst is not null and src <> dst group by src, dst""",
    "doc_line": f"""select distinct src, {HEX.format("line")} as dst, 1::bigint as w from (select doc_id as src, trim(unnest(string_split(text, chr(10)))) as line from documents) where length(line) >= 20""",
    "page_link": f"""select distinct src, {HEX.format("path")} as dst, 1::bigint as w from (select page_id as src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as path from pages)""",
    "conv_chain": """select src, dst, 1::bigint as w from (select conv_id * 1000 + turn as src, conv_id * 1000 + lead(turn) over (partition by conv_id order by turn) as dst
        from (select distinct conv_id, turn from conversations)) where dst is not null""",
}


def _with(name: str = "part_chain", recursive: bool = False) -> str:
    return f"with {'recursive ' if recursive else ''}e as materialized ({EDGES[name]}), v as (select id, sum(o)::bigint as deg from (select src as id, 1 as o from e union all select dst, 0 from e) group by id)"


def _steps(start: str, step: str, k: int) -> str:
    parts = [f"r0 as materialized ({start})"]
    parts += [f"r{i} as materialized ({step.format(p=i - 1)})" for i in range(1, k + 1)]
    return ", ".join(parts)


def _pagerank_exact(k: int, graph: str = "part_chain") -> str:
    step = """select v.id, 150000000 + 85 * coalesce(s, 0) // 100 as rank from v left join
        (select dst, sum(rank // deg)::bigint as s from e join r{p} on r{p}.id = e.src join v on v.id = e.src group by dst) m on m.dst = v.id"""
    return f"{_with(graph)}, {_steps('select id, 1000000000::bigint as rank from v', step, k)} select id, rank::bigint as rank from r{k}"


def _pagerank_prob(k: int, graph: str, spread: bool) -> str:
    extra = "+ 0.85 * (select coalesce(sum(rank), 0) from r{p} join v using (id) where deg = 0) / n" if spread else ""
    step = f"""select v.id, 0.15::double / n + 0.85::double * coalesce(s, 0) {extra} as rank from v cross join c left join
        (select dst, sum(rank / deg) as s from e join r{{p}} on r{{p}}.id = e.src join v on v.id = e.src group by dst) m on m.dst = v.id"""
    return f"{_with(graph)}, c as (select count(*)::double as n from v), {_steps('select id, 1 / n as rank from v cross join c', step, k)} select id, round(rank, 9) as rank from r{k}"


_WEIGHTED = f"""{_with()}, t as (select src, sum(w)::double as t from e group by src),
{_steps("select id, 1::double as rank from v", "select v.id, 0.15::double + 0.85::double * coalesce(s, 0) as rank from v left join (select e.dst, sum(rank * (w / t)) as s from e join t using (src) join r{p} on r{p}.id = e.src group by e.dst) m on m.dst = v.id", 3)}
select id, round(rank, 6) as rank from r3"""


def _bfs(graph: str, sources: str, depth: int) -> str:
    return f"""{_with(graph, True)}, b(id, level) as (select unnest([{sources}]::bigint[]), 0::bigint union select e.dst, b.level + 1 from b join e on e.src = b.id where b.level < {depth}),
low as (select id, min(level) as level from b group by id) select v.id, level from v left join low using (id)"""


def _wcc(graph: str) -> str:
    return f"""{_with(graph, True)}, u as materialized (select src as a, dst as b from e union select dst, src from e),
c(id, label) using key (id) as (select id, id from v union select u.b, min(c.label) from c join u on u.a = c.id join recurring.c as r on r.id = u.b where c.label < r.label group by u.b)
select id, label from c"""


_SSSP = f"""{_with("part_chain", True)}, c(id, dist) using key (id) as (select id, case when id = 0 then 0 end::bigint from v
union select e.dst, min(c.dist + e.w) from c join e on e.src = c.id join recurring.c as r on r.id = e.dst where c.dist + e.w < coalesce(r.dist, 9000000000000000000) group by e.dst) select id, dist from c"""

_WIDEST = f"""{_with("part_chain", True)}, c(id, width) using key (id) as (select id, case when id = 0 then 4611686018427387904 end::bigint from v
union select e.dst, max(least(c.width, e.w)) from c join e on e.src = c.id join recurring.c as r on r.id = e.dst where c.width is not null and least(c.width, e.w) > coalesce(r.width, 0) group by e.dst) select id, width from c"""

_U = "u as materialized (select distinct least(src, dst) as a, greatest(src, dst) as b from e where src <> dst), n as materialized (select a, b from u union all select b, a from u)"
_TRIANGLES = "found as (select x.a, x.b, y.b as c from u x join u y on x.b = y.a join u z on z.a = x.a and z.b = y.b)"


def _minhash(graph: str, rounds: int) -> str:
    cols = ", ".join(f"min(('0x' || substr(md5('1:{r}:' || b), 1, 12))::bigint) as h{r}" for r in range(rounds))
    z = " + ".join(f"(p.h{r} = q.h{r})::bigint" for r in range(rounds))
    return f"{_with(graph)}, {_U}, low as materialized (select a as id, count(*) as deg, {cols} from n group by a), g as (select n.a, n.b, p.deg as da, q.deg as db, {z} as z from n join low p on p.id = n.a join low q on q.id = n.b)"


def _bp(edges: str, vertices: str, prior: str, m: int, k: int) -> str:
    step = f"""select id, state, pr, x / sum(x) over (partition by id) as p from (select id, state, pr, exp(l - max(l) over (partition by id)) as x from (
        select r{{p}}.id, r{{p}}.state, pr, ln(pr) + coalesce(s, 0) as l from r{{p}} left join
        (select dst, state, sum(ln(w * p + (1 - w) / {m - 1} * (1 - p))) as s from be join r{{p}} on r{{p}}.id = be.src group by dst, state) q on q.dst = r{{p}}.id and q.state = r{{p}}.state))"""
    start = f"select id, state, {prior} as pr, {prior} as p from {vertices}, range({m}) s(state)"
    return f"{edges}, {_steps(start, step, k)} select id, state::integer as state, round(p, 6) as p from r{k}"


def _chain_sql(order: int, source: str) -> str:
    """Hilbert positions by one nested select a level."""
    from tilegraph.functions.curve import AFTER, DIGIT, start_state

    q = f"select bi, bj, 0::bigint as d, {int(start_state(order))} as s from ({source})"
    for level in range(order - 1, -1, -1):
        at = f"s * 4 + ((bi >> {level}) & 1) * 2 + ((bj >> {level}) & 1) + 1"
        q = f"select bi, bj, d + ({DIGIT}[{at}]::bigint << {2 * level}) as d, {AFTER}[{at}] as s from ({q})"
    return q


_BLOCKS = "select distinct src // 16 as bi, dst // 16 as bj from e"
LEAST_ORDER = 8
#: The blocks and the order of a walk that holds them all.
_LEVEL = f"placed as materialized ({_BLOCKS}), lv as materialized (select greatest({LEAST_ORDER}, length(bin(max(greatest(bi, bj))::bigint))) as lv from placed)"


def _z(order: int) -> str:
    return " + ".join(f"(((bi >> {i}) & 1) << {2 * i + 1}) + (((bj >> {i}) & 1) << {2 * i})" for i in range(order))


def _fill(walk: str, graph: str = "page_link", side: int = 64, most: int = 128, compact: bool = True) -> str:
    """One edge a step; the open tile is a list in order of first appearance."""
    d = {"row": "bi * (1 << lv) + bj", "column": "bj * (1 << lv) + bi", "z": f"({_z(8)})"}
    ids = "row_number() over (order by id) - 1" if compact else "id"
    placed = f"""{_with(graph, True)}, ids as (select id, {ids} as n from v), placed as (select a.n as src, b.n as dst, a.n // {side} as bi, b.n // {side} as bj
        from e join ids a on a.id = e.src join ids b on b.id = e.dst), lv as (select greatest(1, length(bin((max(greatest(src, dst)) // {side})::bigint))) as lv from placed)"""
    if walk == "hilbert":
        placed += f", {_levels_sql()}"
        edges = "select * from placed join hil using (bi, bj)"
    else:
        edges = f"select *, {d[walk]} as d from placed cross join lv"
    ends = "case when o.src = o.dst then [o.src] else [o.src, o.dst] end"
    fresh = f"list_filter({ends}, lambda x: not list_contains(w.open, x))"
    step = f"""walk(n, tile, seq, src, dst, open) as (select 0::bigint, 0::bigint, -1::bigint, null::bigint, null::bigint, []::bigint[]
    union all select n, case when fits then tile else tile + 1 end, case when fits then seq + 1 else 0 end, src, dst, case when fits then list_concat(open, fresh) else ends end
      from (select o.n, o.src, o.dst, w.tile, w.seq, w.open, {ends} as ends, {fresh} as fresh, len(w.open) + len({fresh}) <= {most} as fits from walk w join o on o.n = w.n + 1))"""
    order = "o as materialized (select row_number() over (order by d, dst, src) as n, src, dst from (" + edges + "))"
    return f"{placed}, {order}, {step} select tile as tile_id, seq, src, dst, (list_position(open, src) - 1)::bigint as ls, (list_position(open, dst) - 1)::bigint as lt from walk where n > 0"


def _levels_sql(least: int = 1, most: int = 12) -> str:
    """Hilbert positions for whatever order the ids need, from ``least`` to ``most`` levels."""
    parts = []
    for order in range(least, most + 1):
        parts.append(f"select bi, bj, d from ({_chain_sql(order, f'select distinct bi, bj from placed cross join lv where lv = {order}')})")
    return "hil as materialized (" + " union all ".join(parts) + ")"


def _rmat(least: int, factor: int, most: int = 24) -> str:
    """One edge an order; levels from ``least`` to ``most``, as the orders need."""
    levels = ", ".join(f"case when {i} < scale then ('0x' || substr(md5('1:' || o_orderkey || ':{i}'), 1, 8))::bigint % 100 end as q{i}" for i in range(most))
    src = " + ".join(f"(case when q{i} >= 76 then {1 << i} else 0 end)" for i in range(most))
    dst = " + ".join(f"(case when (q{i} >= 57 and q{i} < 76) or q{i} >= 95 then {1 << i} else 0 end)" for i in range(most))
    scale = f"select greatest({least}, length(bin(((count(*) - 1) // {factor})::bigint))) as scale from orders"
    return f"select src::bigint as src, dst::bigint as dst, count(*) as w from (select {src} as src, {dst} as dst from (select {levels} from orders, ({scale}))) where src <> dst group by all"


_STAGED = {
    "spmv_once": "select v.id, coalesce(y, 0)::bigint as y from v left join (select dst as id, sum(w * round(p_retailprice * 100)::bigint)::bigint as y from e join part on p_partkey = src group by dst) using (id)",
    "spmv_transpose": "select v.id, coalesce(y, 0)::bigint as y from v left join (select src as id, sum(w * round(p_retailprice * 100)::bigint)::bigint as y from e join part on p_partkey = dst group by src) using (id)",
}


def oracle_sql() -> dict[str, str]:
    from tilegraph import oracles_variants
    from tilegraph.catalog_queries import ORDER, RMAT

    out = {f"edges_{n}": q for n, q in EDGES.items()}
    exact = _pagerank_exact(10)
    out |= {
        k: exact
        for k in (
            "pagerank_exact_k", "pagerank_tiles", "pagerank_packed", "pagerank_small", "pagerank_salted", "baseline_vertex_index_pr", "baseline_edge_stream_pr", "baseline_triplets_pr",
            "baseline_spread_pr", "baseline_cached_pr", "baseline_grid_pr", "baseline_pagerank_minimal",
        )
    }
    out |= {k: f"{_with()} {q}" for k, q in _STAGED.items()}
    ones = "select id, 1::bigint as y from v"
    out["spmv_five"] = f"{_with()}, {_steps(ones, 'select v.id, coalesce(s, 0)::bigint as y from v left join (select dst, sum(y) as s from e join r{p} on r{p}.id = e.src group by dst) m on m.dst = v.id', 5)} select id, y from r5"
    chain_levels = _bfs("part_chain", "0", 8)
    out |= {
        "pagerank_prob_k": _pagerank_prob(5, "part_chain", False), "pagerank_spread_k": _pagerank_prob(5, "supply_web", True), "pagerank_weighted_k": _WEIGHTED,
        "pagerank_tolerance": "select true as stopped, true as close",
        "bfs_levels": chain_levels, "baseline_grid_bfs": chain_levels, "baseline_frontier_bfs": chain_levels, "bfs_multi": _bfs("part_chain", "0, 7, 11", 8),
        "bfs_selective_tiles": _bfs("supply_web", "0", 6), "wcc_labels": _wcc("page_link"), "baseline_edge_stream_wcc": _wcc("page_link"), "wcc_doc_line": _wcc("doc_line"),
        "wcc_waves": _wcc("conv_chain"), "wcc_sizes": f"select label, count(*) as n from ({_wcc('conv_chain')}) group by label", "sssp_dist": _SSSP, "sssp_packed": _SSSP, "widest": _WIDEST,
        "bfs_parents": f"{chain_levels.replace('select v.id, level from v left join low using (id)', '')}, lv as (select v.id, level from v left join low using (id)) "
        "select lv.id, lv.level, p.parent from lv left join (select e.dst as id, min(e.src) as parent from e join lv a on a.id = e.src join lv b on b.id = e.dst where b.level = a.level + 1 group by e.dst) p using (id)",
        "triangles_exact": f"{_with()}, {_U}, {_TRIANGLES} select id, count(*) as triangles from (select unnest([a, b, c]) as id from found) group by id",
        "triangles_minhash": f"{_minhash('part_chain', 4)} select a as id, (sum(1000 * (da + db) * z // (z + 4))::bigint // 2)::bigint as estimate from g group by a",
        "triangles_minhash_vertex": f"{_minhash('part_chain', 4)} select a as id, ((1000 * (da * da + sum(db)::bigint) * sum(z)::bigint) // (2 * (sum(z)::bigint + 4 * da)))::bigint as estimate from g group by a, da",
        "triangle_error": f"{_minhash('user_relay', 16)}, {_TRIANGLES} select (select (sum(x)::bigint // 3000)::bigint from (select sum(1000 * (da + db) * z // (z + 16))::bigint // 2 as x from g group by a)) as estimate, (select count(*) from found) as exact",
        "bp_m10": _bp(_with("user_relay").replace("select src, dst, count(*) as w", "select src, dst, count(*) as w0") + ", be as (select src, dst, 0.3::double as w from e)", "v", "case when state = id % 10 then 0.55::double else 0.05::double end", 10, 3),
        "bp_m2": _bp(_with("doc_line") + ", be as (select src, dst, 0.8::double as w from e union select dst, src, 0.8::double from e), lab as (select doc_id as id, max(quality) as q from labels group by 1), vl as (select id, q from v left join lab using (id))",
                     "vl", "case when q = 1 then case when state = 0 then 0.9::double else 1 - 0.9::double end when q = 0 then case when state = 0 then 0.1::double else 1 - 0.1::double end else 0.5::double end", 2, 3),
        "degrees": f"{_with()} select id, sum(o)::bigint as out_deg, sum(i)::bigint as in_deg from (select src as id, 1 as o, 0 as i from e union all select dst, 0, 1 from e) group by id",
        "degree_histogram": f"{_with()} select deg as out_deg, count(*) as n from v group by deg",
        "vertex_meta": f"{_with()} select p_partkey as id, (select count(*) from e where src = p_partkey) as out_deg, (select count(*) from e where dst = p_partkey) as in_deg from part",
        "compact_ids": f"{_with('page_link')}, ids as (select id, row_number() over (order by id) - 1 as n from v) select a.n as src, b.n as dst from e join ids a on a.id = src join ids b on b.id = dst",
        "canonical_undirected": f"{_with()}, {_U} select a as u, b as v from u",
        "subgraph": f"{_with()}, deg as (select id, sum(o) as o, sum(i) as i from (select src as id, 1 as o, 0 as i from e union all select dst, 0, 1 from e) group by id), k as (select id from deg where o > i), "
        "h as (select * from e where w > 25 and src in (from k) and dst in (from k)) select id, (select count(*) from h where src = id) as out_deg, (select count(*) from h where dst = id) as in_deg from k",
        "two_hops": f"select id, level::integer as hop from ({chain_levels}) where level <= 2",
        "knn_edges": """with p as (select a.vec_id as src, b.vec_id as dst, round(list_distance(a.embedding::double[], b.embedding::double[]), 9) as d from embeddings a join embeddings b on a.vec_id <> b.vec_id)
            select src, dst from (select *, row_number() over (partition by src order by d, dst) as r from p) where r <= 8""",
        "curve_blocks_hilbert": f"{_with()}, {_LEVEL}, {_levels_sql(ORDER, 16)} select bi, bj, d from hil",
        "curve_blocks_row": f"{_with()}, {_LEVEL} select bi, bj, bi * (1::bigint << lv) + bj as d from placed, lv", "curve_blocks_column": f"{_with()}, {_LEVEL} select bi, bj, bj * (1::bigint << lv) + bi as d from placed, lv",
        "curve_blocks_zorder": f"{_with()} select bi, bj, ({_z(24)})::bigint as d from ({_BLOCKS})",
        "curve_roundtrip": f"{_with()} select bi, bj, true as same_i, true as same_j from ({_BLOCKS})",
        "tile_fill": _fill("hilbert"), "tile_fill_row": _fill("row"), "tile_fill_column": _fill("column"),
        "tile_index": f"select tile_id, local_id, id, bool_or(s) as is_src, bool_or(t) as is_tgt from (select tile_id, ls as local_id, src as id, true as s, false as t from ({_fill('hilbert')}) union all "
        f"select tile_id, lt, dst, false, true from ({_fill('hilbert')})) group by 1, 2, 3",
        "tile_roundtrip": EDGES["part_chain"], "contention": f"{_with()} select dst % 8 as bucket, count(*) as updates from e group by 1",
        **_tile_measures(),
        "rmat_edges": _rmat(*RMAT), "rmat_degrees": f"select n, count(*) as vertices from (select src, count(*) as n from ({_rmat(*RMAT)}) group by src) group by n",
        "op_udtf": None, "op_pandas_agg": f"{_with()} select dst, median(w)::double as median_w from e group by dst",
    }
    out |= _operators() | oracles_variants.oracle_sql(out)
    return {k: q for k, q in out.items() if q}


def _catalog(walk: str = "hilbert", graph: str = "part_chain", side: int = 256, most: int = 512) -> str:
    """Tiles t, their index x and their sizes c."""
    return f"""with recursive t as materialized ({_fill(walk, graph, side, most, False)}),
x as materialized (select tile_id, id, bool_or(s) as is_src, bool_or(t) as is_tgt from (select tile_id, src as id, true as s, false as t from t union all select tile_id, dst, false, true from t) group by 1, 2),
c as materialized (select *, case when n_edges > 2 * n_targets then 'rows' else 'list' end as enc, 8 * n_vertices + least(4 * n_edges, 2 * n_edges + 4 * n_targets) as bytes
  from (select tile_id, count(*) as n_edges, count(distinct lt) as n_targets, greatest(max(ls), max(lt)) + 1 as n_vertices from t group by 1))"""


def _tile_measures() -> dict[str, str]:
    cat, web = _catalog(), _catalog("hilbert", "supply_web", 4096, 512)
    sizes = "count(*) as tiles, sum(n_edges)::bigint as edges, sum(n_vertices)::bigint as mirrors, sum(bytes)::bigint as bytes"
    level = f"lvl as materialized ({_bfs('supply_web', '0', 6)})"
    best = 100 / 50e6 * 64 / 61 * 100e6
    parts = f"p as (select tile_id, n_edges, least(greatest(1, ceil(n_edges / {best!r}::double)::bigint), n_edges) as n from c)"
    policies = " union all ".join(f"select '{n}' as policy, count(*) as tiles, sum({q})::bigint as parts from c" for n, q in (
        ("one", "1"), ("formula", "least(greatest(1, ceil(n_edges / 209.8::double)::bigint), n_edges)"), ("ten_fold", "least(greatest(1, ceil(n_edges / 209.8::double)::bigint * 10), n_edges)")))
    walks = " union all ".join(f"select '{w}' as walk, tiles, bytes, mirrors from ({_catalog(w)} select {sizes} from c)" for w in ("hilbert", "row", "column", "z"))
    return {
        "tile_sizes": f"{cat} select * from c",
        "size_report": f"{cat}, s as (select {sizes} from c) select *, 8 * edges as raw_bytes, 10000 * (8 * edges - bytes) // (8 * edges) as reduction, 1000 * bytes // edges as bytes_per_edge from s",
        "walk_sizes": walks, "tile_encoding_choice": f"{cat} select tile_id, true as same_enc, true as same_bytes from c",
        "split_parts": f"{cat}, {parts} select tile_id, part, part * n_edges // n as from_edge, (part + 1) * n_edges // n as to_edge from p, lateral (select unnest(range(n)) as part)",
        "split_policies": f"{cat} {policies}",
        "round_robin_load": f"{cat} select tile_id % 4 as worker, count(*) as tiles, sum(bytes)::bigint as bytes, sum(n_edges)::bigint as edges from c group by 1",
        "stripe_load": f"{cat} select (id // 16) % 4 as owner, count(*) as updates from x where is_tgt group by 1", "range_load": f"{cat} select id // 500 as owner, count(*) as updates from x where is_tgt group by 1",
        "neighbour_overlap": f"{cat}, n as (select tile_id, count(*) as n from x group by 1), sh as (select a.tile_id, count(*) as shared from x a join x b on b.tile_id = a.tile_id + 1 and a.id = b.id group by 1) "
        "select a.tile_id, coalesce(shared, 0) as shared, a.n + b.n - coalesce(shared, 0) as all_ids from n a join n b on b.tile_id = a.tile_id + 1 left join sh on sh.tile_id = a.tile_id",
        "burst": f"{cat}, per as (select tile_id, (id // 16) % 4 as owner, count(*) as n from x where is_tgt group by 1, 2) select owner, max(s)::bigint as most from "
        "(select owner, sum(n) over (partition by owner order by tile_id range between 3 preceding and current row) as s from per) group by owner",
        "traffic": f"{cat} select sum(n_vertices)::bigint as mirrors, sum(n_targets)::bigint as partials, sum(n_edges)::bigint as edges from c",
        "tile_histogram": f"{cat} select bytes // 1024 as bucket, count(*) as tiles, sum(bytes)::bigint as bytes from c group by 1",
        "active_tiles_bfs": f"{web}, {level} select level::integer as step, count(distinct tile_id) as tiles from x join lvl using (id) where is_src and level in (0, 1) group by 1",
        "io_saved_bfs": f"{web}, {level}, hit as (select distinct level as step, tile_id from x join lvl using (id) where is_src and level is not null) "
        "select step, count(*) as tiles, sum(bytes)::bigint as bytes, (select sum(bytes) from c)::bigint as all_bytes from hit join c using (tile_id) group by step",
    }


def _operators() -> dict[str, str]:
    a_r = {"a": "select l_partkey as src, l_suppkey as dst from lineitem where l_returnflag = 'A'", "r": "select l_partkey as src, l_suppkey as dst from lineitem where l_returnflag = 'R'"}
    customers = "customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"
    us = "epoch_us(ts)"
    return {
        "op_hash_join": "select o_custkey, count(*) as n_lines from lineitem join orders on l_orderkey = o_orderkey group by 1",
        "op_merge_join": "select o_orderpriority, sum(l_quantity)::bigint as qty from lineitem join orders on l_orderkey = o_orderkey group by 1",
        "op_broadcast_join": "select s_suppkey, n_name from supplier join nation on s_nationkey = n_nationkey",
        "op_left_join": "select c_custkey, count(o_orderkey) as n_orders from customer left join orders on c_custkey = o_custkey group by 1",
        "op_full_join": "select a, b from (select c_custkey as a from customer where c_acctbal < 0) full join (select distinct o_custkey as b from orders where o_totalprice > 300000) on a = b",
        "op_semi": "select p_partkey from part where p_partkey in (select l_partkey from lineitem where l_quantity > 45)",
        "op_anti": "select p_partkey from part where p_partkey not in (select l_partkey from lineitem where l_quantity > 45)",
        "op_theta_join": "select a.p_partkey as a, b.p_partkey as b from part a join part b on a.p_partkey < b.p_partkey and abs(a.p_retailprice - b.p_retailprice) <= 2",
        "op_range_join": f"select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id where a.event_type = 'click' and b.event_type = 'purchase' and epoch_us(b.ts) between epoch_us(a.ts) and epoch_us(a.ts) + 600000000",
        "op_stream_join": f"select a.event_id as click, b.event_id as purchase from events a join events b on a.user_id = b.user_id where a.event_type = 'click' and b.event_type = 'purchase' and epoch_us(b.ts) between epoch_us(a.ts) and epoch_us(a.ts) + 600000000",
        "op_asof": f"select a.event_id as click, (select b.event_id from events b where b.user_id = a.user_id and b.event_type = 'purchase' and b.ts <= a.ts order by b.ts desc, b.event_id desc limit 1) as purchase from events a where a.event_type = 'click'",
        "op_lateral_topk": "select c_custkey, o_orderkey from (select o_custkey as c_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_orderdate desc, o_orderkey desc) as r from orders) where r <= 3",
        "op_self_wedges": f"{_with()} select id, i * o as wedges from (select dst as id, count(*) as i from e group by 1) join (select src as id, count(*) as o from e group by 1) using (id)",
        "op_cross": "select r_name, c_mktsegment from region, (select distinct c_mktsegment from customer)",
        "op_scalar_subquery": "with n as (select o_custkey, count(*) as n from orders group by 1) select * from n where n > (select avg(n) from n)",
        "op_exists": "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 400000)",
        "op_group_agg": "select l_returnflag, l_linestatus, sum(l_quantity)::bigint as qty, round(avg(l_quantity), 6) as avg_qty, min(l_extendedprice) as low, max(l_extendedprice) as high, count(*) as n, count(distinct l_partkey) as parts from lineitem group by 1, 2",
        "op_partial_final": "select l_suppkey, sum(l_quantity)::bigint as qty from lineitem group by 1",
        "op_grouping_sets": f"select c_mktsegment, r_name, count(*) as n from {customers} group by grouping sets ((c_mktsegment, r_name), (r_name), ())",
        "op_cube": f"select c_mktsegment, r_name, count(*) as n from {customers} group by cube (c_mktsegment, r_name)",
        "op_rollup": f"select r_name, n_name, count(*) as n from {customers} group by rollup (r_name, n_name)",
        "op_pivot": "select strftime(ts, '%Y-%m-%d') as day, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'purchase') as purchase, count(*) filter (event_type = 'view') as view from events group by 1",
        "op_having": "select o_custkey, count(*) as n from orders group by 1 having count(*) >= 15",
        "op_approx_distinct": "select count(distinct l_partkey) as e, true as close from lineitem",
        "op_quantiles": "select median(l_quantity) as median, true as close from lineitem",
        "op_rank": "select o_orderkey, row_number() over (partition by o_custkey order by o_totalprice, o_orderkey)::integer as r, dense_rank() over (partition by o_custkey order by o_orderstatus)::integer as k from orders",
        "op_ntile": "select o_orderkey, ntile(4) over (partition by o_custkey order by o_totalprice, o_orderkey)::integer as quarter from orders",
        "op_lag_lead": "select o_orderkey, lag(o_orderkey) over w as before, date_diff('day', o_orderdate::date, (lead(o_orderdate) over w)::date) as gap_days from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)",
        "op_frame_rows": "select event_id, count(*) over w as n, min(event_id) over w as first_id from events window w as (partition by user_id order by ts, event_id rows between 2 preceding and current row)",
        "op_frame_range": f"select event_id, count(*) over (partition by user_id order by {us} range between 3600000000 preceding and current row) as n_hour from events",
        "op_sort": "select o_orderkey, o_totalprice from orders order by 2, 1", "op_topk": "select o_orderkey, o_totalprice from orders order by 2 desc, 1 limit 10",
        "op_topk_group": "select * from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey)::integer as r from orders) where r <= 3",
        "op_tumbling": f"select {us} // 3600000000 * 3600000000 as start_us, event_type, count(*) as n from events group by 1, 2",
        "op_stream_tumbling": f"select {us} // 3600000000 * 3600000000 as start_us, event_type, count(*) as n from events group by 1, 2",
        "op_sliding": f"select ({us} // 3600000000 - k) * 3600000000 as start_us, event_type, count(*) as n from events, range(2) t(k) group by 1, 2",
        "op_session": f"select user_id, min(us) as start_us, count(*) as n from (select user_id, us, sum(new) over (partition by user_id order by us, event_id) as s from (select user_id, event_id, {us} as us, "
        f"case when {us} - lag({us}) over (partition by user_id order by {us}, event_id) < 1800000000 then 0 else 1 end as new from events)) group by user_id, s",
        "op_scan_project": "select l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) as net from lineitem",
        "op_filter_pred": "select l_orderkey, l_linenumber, l_partkey, l_quantity from lineitem where l_quantity between 10 and 20 and l_returnflag in ('A', 'R') and l_linestatus like 'F%' and l_shipdate is not null",
        "op_edge_filter_time": """select distinct src, dst from (select l_partkey as src, lead(l_partkey) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) as dst from lineitem
            where l_orderkey in (select o_orderkey from orders where o_orderdate >= timestamp '1996-01-01' and o_orderdate < timestamp '1997-01-01')) where dst is not null and src <> dst""",
        "op_union": f"{a_r['a']} union {a_r['r']}", "op_union_all": f"{a_r['a']} union all {a_r['r']}", "op_intersect": f"{a_r['a']} intersect {a_r['r']}", "op_intersect_all": f"{a_r['a']} intersect all {a_r['r']}",
        "op_except": f"{a_r['a']} except {a_r['r']}", "op_except_all": f"{a_r['a']} except all {a_r['r']}", "op_distinct": f"{_with()} select distinct src from e",
        "op_dedupe": "select o_custkey, min(o_orderkey) as o_orderkey from orders group by 1",
        "op_string_funcs": "select item_id, md5(text) as h, length(text) as n, len(string_split(text, ' ')) as words, substr(upper(text), 1, 5) as head, regexp_replace(text, '[aeiou]', '', 'g') as bare from benchmark",
        "op_date_funcs": "select o_orderkey, year(o_orderdate) as y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as month, date_diff('day', date '1992-01-01', o_orderdate::date) as days, strftime(o_orderdate + interval 2 month, '%Y-%m') as later from orders",
        "op_math_funcs": "select l_orderkey, l_linenumber, l_partkey, round(ln(l_quantity + 1), 6) as ln, floor(l_quantity / 7)::bigint as f, l_partkey % 7 as m from lineitem",
        "op_bit_funcs": "select l_orderkey, l_linenumber, l_partkey & 255 as low, xor(l_partkey, l_suppkey) as x, l_partkey >> 3 as r from lineitem",
        "op_array_funcs": "select vec_id, list_sum(e)::bigint as total, list_max(e) as top, len(list_filter(e, lambda x: x > 0)) as positive from (select vec_id, list_transform(embedding, lambda x: round(x * 1000)::bigint) as e from embeddings)",
        "op_map_funcs": "select o_custkey, o_orderstatus as status, count(*) as n from orders group by 1, 2",
        "op_json_funcs": "select event_id, (props->>'$.k')::bigint as k, (props->>'$.k')::bigint as k2 from events",
        "op_explode_links": "select page_id, (unnest(range(len(p))))::bigint as pos, unnest(p) as path from (select page_id, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) as p from pages)",
        "op_recursive_path": f"with recursive e as ({EDGES['conv_chain']}), walk(root, id, depth) as (select src, src, 0 from e where src not in (select dst from e) union all select root, e.dst, depth + 1 from walk join e on e.src = walk.id) select root, count(*) as reached, max(depth) as depth from walk group by root",
        "op_sources_csv_json_orc": "select count(*) as n, sum(n_nationkey)::bigint as s, sum(n_regionkey)::bigint as t, fmt from nation, (select unnest(['csv', 'json', 'orc', 'parquet']) as fmt) group by fmt",
        "op_udf": f"{_with()}, {_LEVEL}, {_levels_sql(LEAST_ORDER, 24)} select bi, bj, d, true as same from hil",
        "op_stream_dedupe": "select event_id, user_id from events", "op_stream_static_join": "select event_id, c_mktsegment from events left join customer on user_id = c_custkey",
        "op_stream_relay": "select user_id, count(*) as n, arg_max(event_type, (ts, event_id)) as last_type from events group by 1",
    }
