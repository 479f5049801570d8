"""SQL of the variants and sweeps."""

from __future__ import annotations

from tilegraph import oracles as o
from tilegraph.catalog_variants import BEST, LIMITS, POTENTIAL, ROUNDS

_UNIT = "select v.id, 0.15::double + 0.85::double * coalesce(s, 0) as rank from v left join (select dst, sum(rank / deg) as s from e join r{p} on r{p}.id = e.src join v on v.id = e.src group by dst) m on m.dst = v.id"
_PRODUCT = "select id, y / max(abs(y)) over () as y from (select v.id, coalesce(s, 0)::double as y from v left join (select dst, sum(w * y) as s from e join r{p} on r{p}.id = e.src group by dst) m on m.dst = v.id)"


def _largest() -> str:
    return f"""{o._with("conv_chain", True)}, c(id, label) using key (id) as (select id, id from v
union select e.dst, max(c.label) from c join e on e.src = c.id join recurring.c as r on r.id = e.dst where c.label > r.label group by e.dst) select id, label from c"""


def _bp_matrix() -> str:
    cells = ", ".join(f"({y}, {x}, {p}::double)" for y, row in enumerate(POTENTIAL) for x, p in enumerate(row))
    told = "select e.dst, e.src, f.x, sum(f.p * r{p}.p) as m from e join r{p} on r{p}.id = e.src join f on f.y = r{p}.state group by 1, 2, 3"
    step = f"""select id, state, pr, x / sum(x) over (partition by id) as p from (select id, state, pr, exp(l - max(l) over (partition by id)) as x from (
        select r{{p}}.id, r{{p}}.state, pr, ln(pr) + coalesce(s, 0) as l from r{{p}} left join (select dst, x as state, sum(ln(m)) as s from ({told}) group by 1, 2) q on q.dst = r{{p}}.id and q.state = r{{p}}.state))"""
    prior = "case when id % 2 = 0 then case when state = 0 then 0.7::double else 0.3::double end when state = 0 then 0.4::double else 0.6::double end"
    start = f"select id, state, {prior} as pr, {prior} as p from v, range(2) s(state)"
    return f"{o._with('user_relay')}, f(y, x, p) as (values {cells}), {o._steps(start, step, 2)} select id, state::integer as state, round(p, 6) as p from r2"


def _sizes(name: str, value: str, catalog: str, index: int = 8) -> str:
    size = "bytes" if index == 8 else f"(bytes - {8 - index} * n_vertices)"
    sums = f"count(*) as tiles, sum(n_edges)::bigint as edges, sum(n_vertices)::bigint as mirrors, sum({size})::bigint as bytes"
    tag = f"{value} as {name}, " if name else ""
    return f"select {tag}*, 10000 * (8 * edges - bytes) // (8 * edges) as reduction from ({catalog} select {sums} from c)"


def _triangles(rounds: int) -> str:
    return f"select {rounds} as rounds, (sum(x)::bigint // 3000)::bigint as estimate from ({o._minhash('user_relay', rounds)} select sum(1000 * (da + db) * z // (z + {rounds}))::bigint // 2 as x from g group by a)"


def oracle_sql(base: dict[str, str]) -> dict[str, str]:
    exact, levels, components = o._pagerank_exact(10), o._bfs("part_chain", "0", 8), o._wcc("page_link")
    web, cat, e = o._bfs("supply_web", "0", 6), o._catalog(), o._with()
    parted = " union all ".join(
        f"select '{name}' as policy, count(distinct (tile_id, ((seq + 1) * n - 1) // n_edges, dst)) as partials from (select t.*, c.n_edges, {n} as n from t join c using (tile_id))"
        for name, n in (("one", "1"), ("formula", f"least(greatest(1, ceil(c.n_edges / {BEST}::double)::bigint), c.n_edges)"), ("ten_fold", f"least(greatest(1, ceil(c.n_edges / {BEST}::double)::bigint * 10), c.n_edges)"))
    )
    both = "select src, dst, w from e union all select dst, src, w from e"
    out = {k: exact for k in ("pagerank_unmerged", "pagerank_resumed", "pagerank_split", "pagerank_over_split", "pagerank_striped", "pagerank_held", "pagerank_snapshots_beside", "pagerank_on_row", "pagerank_on_column")}
    out |= {k: levels for k in ("bfs_split", "bfs_striped", "bfs_held", "bfs_on_row", "bfs_on_column", "bfs_packed", "bfs_gather_apply_scatter", "baseline_vertex_index_bfs", "baseline_edge_stream_bfs", "baseline_spread_bfs")}
    out |= {k: components for k in ("baseline_vertex_index_wcc", "baseline_grid_wcc", "baseline_triplets_wcc", "baseline_frontier_wcc")}
    out |= {k: o._wcc("conv_chain") for k in ("wcc_tiles", "wcc_packed", "wcc_split", "wcc_on_row", "wcc_on_column")}
    return out | {
        "pagerank_unit_k": f"{e}, {o._steps('select id, 1::double as rank from v', _UNIT, 5)} select id, round(rank, 6) as rank from r5",
        "bfs_all_tiles": web, "sssp_tiles": o._SSSP, "sssp_split_packed": o._SSSP, "spmv_split": f"{e} {o._STAGED['spmv_once']}",
        "bp_tiles": base["bp_m10"], "triangles_tiles": base["triangles_minhash"], "spmv_packed": f"{e} {o._STAGED['spmv_once']}",
        "spmv_normalised": f"{e}, {o._steps('select id, 1::double as y from v', _PRODUCT, 3)} select id, round(y, 6) as y from r3",
        "in_degree_program": f"{e} select v.id, count(e.dst) as in_deg from v left join e on e.dst = v.id group by v.id", "largest_label": _largest(),
        "three_hop_reach": f"select level as hop, count(*) as vertices from ({web}) where level <= 3 group by level", "bp_matrix": _bp_matrix(),
        "sizes_by_graph": " union all ".join(_sizes("graph", f"'{g}'", o._catalog("hilbert", g, side)) for g, side in (("part_chain", 256), ("user_relay", 256), ("supply_web", 4096))),
        "sizes_by_limit": " union all ".join(_sizes("most", str(m), o._catalog(most=m)) for m in LIMITS), "sizes_short_index": _sizes("", "", cat, 4),
        "plain_sizes": f"{e}, s as (select (select count(*) from e) as edges, (select count(*) from v) as vertices) select *, 8 * edges as raw_bytes, 8 * edges + 8 * (vertices + 1) as row_bytes from s",
        "split_partials": f"{cat} {parted}",
        "burst_ranges": f"{cat}, per as (select tile_id, id // 500 as owner, count(*) as n from x where is_tgt group by 1, 2) select owner, max(s)::bigint as most from "
        "(select owner, sum(n) over (partition by owner order by tile_id range between 3 preceding and current row) as s from per) group by owner",
        "triangle_error_by_rounds": " union all ".join(map(_triangles, ROUNDS)),
        "engine_explain": f"{cat}, s as (select sum(n_vertices)::bigint as r, sum(n_edges)::bigint as m, (select count(distinct id) from x) as n from c) "
        "select 'small' as engine, 16 * r as gather_bytes, 16 * m as edge_message_bytes, 16 * n as broadcast_bytes from s",
        "pagerank_topk": f"select id, rank from ({exact}) order by rank desc, id limit 10", "level_histogram": f"select level, count(*) as n from ({levels}) group by level",
        "rank_with_brand": f"select id, rank, p_brand from ({exact}) left join part on p_partkey = id",
        "symmetrised": f"{e} select src, dst, max(w) as w from ({both}) group by src, dst", "reversed_edges": f"{e} select dst as src, src as dst, w from e",
        "cleaned_edges": "select src, dst, w from (" + o.EDGES["part_chain"] + ")",
        "compact_mapping": f"{o._with('page_link')} select count(*) as ids from v", "curve_by_sql_function": base["curve_blocks_hilbert"],
        "edges_union": f"{e} select src, dst from e union select dst, src from e", "edges_intersect": f"{e} select src, dst from e intersect select dst, src from e",
        "edges_minus": f"{e} select src, dst from e except select dst, src from e",
    }
