"""DuckDB SQL for the registered queries, on the same tables.

Written as chains of common table expressions, apart from the DataFrame code:
latest lines by rank, pairs by a plain self-join, the nine path templates by
unions of joined legs.
"""

from __future__ import annotations

import re

from . import op_queries
from .workloads import ALPHAS, AUX, EPSILONS, EXACT, KS, OVERLAP_METHODS, SHARES, SIZE_METHODS
from .worlds import K_DENSE, K_LAYERED, SEED

EPS, EPS2, RHO = 0.3, 0.8, 0.1


def r6(expr: str) -> str:
    return f"round({expr}, 6) + 0.0"


def div(a: str, b: str) -> str:
    return f"CASE WHEN {b} = 0 THEN 0.0 ELSE round(({a}) / ({b}), 9) + 0.0 END"


def uniform(*parts: str) -> str:
    text = " || '|' || ".join(f"({p})::VARCHAR" for p in parts)
    return f"((('0x' || substr(md5({text}), 1, 12))::BIGINT + 0.5) / 281474976710656.0)"


def view(mod: int, year: int | None) -> str:
    when = f"AND o_orderdate >= TIMESTAMP '{year}-01-01' AND o_orderdate < TIMESTAMP '{year + 1}-01-01'" if year else ""
    return f"""
    lines AS (
        SELECT o_custkey u, l_partkey i, l_quantity q, o_orderdate ts, row_number() OVER (PARTITION BY o_custkey, l_partkey
               ORDER BY l_shipdate DESC, l_orderkey DESC, l_linenumber DESC, l_quantity DESC, o_orderdate DESC) rn
        FROM orders, lineitem WHERE o_orderkey = l_orderkey {when}),
    base AS (
        SELECT u, i, CASE WHEN p_type IN ('ECONOMY', 'STANDARD', 'PROMO') THEN 'src' ELSE 'tgt' END AS dom, ts,
               ((year(ts) - 1995) * 12 + month(ts) - 1)::INTEGER AS step,
               greatest(1, least(5, 5 - 2 * least(abs(c_nationkey % 5 - p_size % 5), 5 - abs(c_nationkey % 5 - p_size % 5))
                   + CASE q::INTEGER % 5 WHEN 0 THEN -1 WHEN 1 THEN 1 ELSE 0 END))::INTEGER AS s
        FROM lines JOIN part ON p_partkey = i JOIN customer ON c_custkey = u WHERE rn = 1),
    seen AS (SELECT * FROM base WHERE u % {mod} = 0 OR (u % 2 = 1 AND dom = 'src') OR (u % 2 = 0 AND dom = 'tgt'))"""


LAYERED = view(20, 1998) + ",\n r AS (SELECT * FROM seen)"
def hiding(tgt: str) -> str:
    return view(5, None) + f""",
    joint AS (SELECT u FROM seen GROUP BY u HAVING count(DISTINCT dom) > 1),
    test AS (SELECT u FROM joint WHERE (u // 5) % 5 = 0),
    hidden AS (SELECT * FROM seen WHERE dom = '{tgt}' AND u IN (FROM test))"""


def cold(tgt: str) -> str:
    return hiding(tgt) + f", r AS (SELECT * FROM seen WHERE NOT (dom = '{tgt}' AND u IN (FROM test)))"


SPLIT, COLD = hiding("tgt"), cold("tgt")


def overlapping(share: int) -> str:
    """Training straddlers of one share; the others' ratings go."""
    return SPLIT + f""",
    tr0 AS (SELECT * FROM seen WHERE NOT (dom = 'tgt' AND u IN (FROM test))),
    r AS (SELECT * FROM tr0 WHERE u NOT IN (SELECT u FROM tr0 GROUP BY u HAVING count(DISTINCT dom) > 1) OR (u // 25) % 5 * 20 + 20 <= {share})"""


def visible(aux: int) -> str:
    """Of users with ten ratings in each domain the first target ratings stay."""
    return view(5, None) + f""",
    test AS (SELECT u FROM seen WHERE (u // 5) % 5 = 0 GROUP BY u HAVING count(*) FILTER (WHERE dom = 'tgt') >= 10 AND count(*) FILTER (WHERE dom = 'src') >= 10),
    nth AS (SELECT *, row_number() OVER (PARTITION BY u, dom ORDER BY ts, i) k FROM seen),
    hidden AS (SELECT * FROM nth WHERE dom = 'tgt' AND u IN (FROM test) AND k > {aux}),
    r AS (SELECT * FROM nth WHERE NOT (dom = 'tgt' AND u IN (FROM test) AND k > {aux}))"""


GRAPH = f""",
    um AS (SELECT u, count(*) n, sum(s)::BIGINT total, avg(s) m FROM r GROUP BY u),
    im AS (SELECT i, r.dom, count(*) n, sum(s)::BIGINT total, avg(s) m, sqrt(sum((s - um.m) * (s - um.m))) norm, sqrt(sum(s * s)) raw_norm
           FROM r JOIN um USING (u) GROUP BY i, r.dom),
    rz AS (SELECT r.*, s - um.m z, s * im.n >= im.total AS likes FROM r JOIN um USING (u) JOIN im USING (i)),
    pr0 AS (SELECT a.i a, b.i b, a.dom da, b.dom db, sum(a.z * b.z) dot, count(*) nc, count(*) FILTER (WHERE a.likes = b.likes) agree,
                   sum(a.s * b.s)::DOUBLE xy, sum(a.s)::DOUBLE sx, sum(b.s)::DOUBLE sy, sum(a.s * a.s)::DOUBLE xx, sum(b.s * b.s)::DOUBLE yy
            FROM rz a JOIN rz b ON a.u = b.u AND a.i < b.i GROUP BY a.i, b.i, a.dom, b.dom),
    pr AS (SELECT pr0.*, x.n na, y.n nb, x.norm norm_a, y.norm norm_b, x.raw_norm ra, y.raw_norm rb,
                  {div('dot', 'x.norm * y.norm')} AS sim, round(agree / (x.n + y.n - nc), 9) AS an
           FROM pr0 JOIN im x ON x.i = a JOIN im y ON y.i = b),
    ed AS (SELECT a i, b j, da di, db dj, sim, agree, an FROM pr UNION ALL SELECT b, a, db, da, sim, agree, an FROM pr),
    bb AS (SELECT DISTINCT i, di AS dom FROM ed WHERE di <> dj),
    tier AS (SELECT DISTINCT i, dom, CASE WHEN i IN (SELECT i FROM bb) THEN 'BB'
                    WHEN i IN (SELECT i FROM ed WHERE di = dj AND j IN (SELECT i FROM bb)) THEN 'NB' ELSE 'NN' END AS tier FROM r)"""


def pruned(k: int) -> str:
    return f""",
    le AS (SELECT ed.*, x.tier ti, y.tier tj FROM ed JOIN tier x ON x.i = ed.i JOIN tier y ON y.i = ed.j
           WHERE agree > 0 AND ((di <> dj AND x.tier = 'BB' AND y.tier = 'BB')
                 OR (di = dj AND ((x.tier = 'NB') <> (y.tier = 'NB'))))),
    pe AS (SELECT * FROM le QUALIFY row_number() OVER (PARTITION BY i, dj, tj ORDER BY sim DESC, j) <= {k})"""


def cut(parts: str, end: str, mid: str, k: int) -> str:
    """Parts between the same ends as one virtual edge, and an end's k best bridge items."""
    return f"""SELECT h, m, t, hops, sim * w ws, w, c FROM (
        SELECT h, m, t, max(hops) hops, sum(c * ws / w) / sum(c) sim, sum(c * w) / sum(c) w, max(c) c FROM {parts} WHERE hops > 0 AND c > 0 GROUP BY h, m, t)
        QUALIFY row_number() OVER (PARTITION BY {end} ORDER BY round(sim, 9) DESC, {mid}) <= {k}"""


def paths(src: str, tgt: str, staged: int | None = None) -> str:
    parts = "ps"
    more = f"""
    hx AS (SELECT h, m, NULL t, hops, ws, w, c FROM head), tx AS (SELECT NULL h, m, t, hops, ws, w, c FROM tail),
    hs AS (SELECT * FROM hx WHERE hops = 0 UNION ALL {cut('hx', 'h', 'm', staged or 0)}),
    ts AS (SELECT * FROM tx WHERE hops = 0 UNION ALL {cut('tx', 't', 'm', staged or 0)}),
    vs AS (SELECT hs.h, ts.t, hs.ws + x.ws + ts.ws ws, hs.w + x.w + ts.w w, hs.c * x.c * ts.c c
           FROM l0 x JOIN hs ON hs.m = x.i JOIN ts ON ts.m = x.j WHERE x.di = '{src}' AND x.dj = '{tgt}'),""" if staged else ""
    if staged:
        parts = "vs"
    return f""",
    l0 AS (SELECT i, j, agree * sim ws, agree::DOUBLE w, an c, di, dj, ti, tj FROM pe),
    head AS (
        SELECT i h, i m, 0 hops, 0.0 ws, 0.0 w, 1.0 c, [i] tr FROM tier WHERE dom = '{src}' AND tier = 'BB'
        UNION ALL SELECT i, j, 1, ws, w, c, [i, j] FROM l0 WHERE di = '{src}' AND dj = '{src}' AND ti = 'NB' AND tj = 'BB'
        UNION ALL SELECT x.i, y.j, 2, x.ws + y.ws, x.w + y.w, x.c * y.c, [x.i, x.j, y.j] FROM l0 x JOIN l0 y ON x.j = y.i
            WHERE x.di = '{src}' AND y.di = '{src}' AND y.dj = '{src}' AND x.ti = 'NN' AND x.tj = 'NB' AND y.tj = 'BB'),
    tail AS (
        SELECT i m, i t, 0 hops, 0.0 ws, 0.0 w, 1.0 c, [i] tr FROM tier WHERE dom = '{tgt}' AND tier = 'BB'
        UNION ALL SELECT i, j, 1, ws, w, c, [i, j] FROM l0 WHERE di = '{tgt}' AND dj = '{tgt}' AND ti = 'BB' AND tj = 'NB'
        UNION ALL SELECT x.i, y.j, 2, x.ws + y.ws, x.w + y.w, x.c * y.c, [x.i, x.j, y.j] FROM l0 x JOIN l0 y ON x.j = y.i
            WHERE x.di = '{tgt}' AND x.dj = '{tgt}' AND y.di = '{tgt}' AND y.dj = '{tgt}' AND x.ti = 'BB' AND x.tj = 'NB' AND y.tj = 'NN'),
    ps AS (SELECT h, t, head.hops + tail.hops + 1 hops, head.ws + x.ws + tail.ws ws, head.w + x.w + tail.w w, head.c * x.c * tail.c c, head.tr || tail.tr tr
           FROM l0 x JOIN head ON head.m = x.i JOIN tail ON tail.m = x.j WHERE x.di = '{src}' AND x.dj = '{tgt}'),
    {more.strip()}
    cs AS (SELECT h, t, round(sum(c * ws / w) / sum(c), 9) + 0.0 v, sum(c) ct, count(*) n FROM {parts} WHERE c > 0 GROUP BY h, t),
    dir AS (SELECT i h, j t, sim FROM ed WHERE di = '{src}' AND dj = '{tgt}'),
    cd AS (SELECT coalesce(cs.h, dir.h) h, coalesce(cs.t, dir.t) t, coalesce(sim, v) v, coalesce(ct, 0.0) ct, coalesce(n, 0) n, sim IS NOT NULL AS direct
           FROM cs FULL JOIN dir ON cs.h = dir.h AND cs.t = dir.t),
    mp AS (SELECT h, t, v, row_number() OVER (PARTITION BY h ORDER BY v DESC, t) rk FROM cd),
    pf AS (SELECT u, t i, avg(s) s, max(step) step FROM r JOIN mp ON mp.h = r.i AND rk = 1 WHERE r.dom = '{src}' GROUP BY u, t)"""


def predicting(k: int, tgt: str) -> str:
    return f""",
    nb AS (SELECT i, j, sim, row_number() OVER (PARTITION BY i ORDER BY sim DESC, j) rk FROM ed WHERE di = '{tgt}' AND dj = '{tgt}' QUALIFY rk <= {k})"""


def sums(nbrs: str, prof: str, fill: bool = False, factor: str = "1.0") -> str:
    """Item-based predictions p(u, i, pred, sup, fb)."""
    down = f"(SELECT sum(abs(sim)) FROM {nbrs} z WHERE z.i = n.i)" if fill else f"sum(abs(n.sim) * {factor})"
    return f"""
    s0 AS (SELECT f.u, n.i, sum(n.sim * (f.s - q.m) * {factor}) up, {down} down, count(*) sup FROM {nbrs} n JOIN {prof} f ON f.i = n.j JOIN im q ON q.i = n.j GROUP BY f.u, n.i),
    p AS (SELECT s0.u, s0.i, im.m + CASE WHEN round(down, 9) = 0 THEN 0 ELSE up / CASE WHEN round(down, 9) = 0 THEN 1 ELSE down END END pred, sup,
                 CASE WHEN round(down, 9) = 0 THEN 'item_mean' END fb FROM s0 JOIN im ON im.i = s0.i)"""


def user_sums(sim: str, ratings: str, mean: str, k: int, fill: bool = False) -> str:
    """User-based predictions p from similarities sim(u, v, sim)."""
    if fill:
        core = f"""
    s0 AS (SELECT un.u, it.i, sum(un.sim * (coalesce(g.s, it.m) - vm.m)) up, sum(abs(un.sim)) down, count(g.s) sup
           FROM un JOIN (SELECT DISTINCT un.u, g.i FROM un JOIN {ratings} g ON g.u = un.v) ui ON ui.u = un.u JOIN (SELECT i, avg(s) m FROM {ratings} GROUP BY i) it ON it.i = ui.i
           JOIN vm ON vm.u = un.v LEFT JOIN {ratings} g ON g.u = un.v AND g.i = it.i GROUP BY un.u, it.i)"""
    else:
        core = f"""
    s0 AS (SELECT un.u, g.i, sum(un.sim * (g.s - vm.m)) up, sum(abs(un.sim)) down, count(*) sup FROM un JOIN {ratings} g ON g.u = un.v JOIN vm ON vm.u = un.v GROUP BY un.u, g.i)"""
    return f"""
    un AS (SELECT u, v, sim, row_number() OVER (PARTITION BY u ORDER BY sim DESC, v) rk FROM {sim} QUALIFY rk <= {k}),
    vm AS (SELECT u, avg(s) m FROM {ratings} GROUP BY u),
    ou AS (SELECT u, avg(s) m FROM {mean} GROUP BY u),{core},
    p AS (SELECT s0.u, s0.i, ou.m + CASE WHEN round(down, 9) = 0 THEN 0 ELSE up / CASE WHEN round(down, 9) = 0 THEN 1 ELSE down END END pred, sup,
                 CASE WHEN round(down, 9) = 0 THEN 'user_mean' END fb FROM s0 JOIN ou ON ou.u = s0.u)"""


def user_sim(name: str, ratings: str, asked: str) -> str:
    return f"""
    {name}_m AS (SELECT i, avg(s) m FROM {ratings} GROUP BY i),
    {name}_y AS (SELECT g.u, g.i, g.s - x.m y FROM {ratings} g JOIN {name}_m x ON x.i = g.i),
    {name}_n AS (SELECT u, sqrt(sum(y * y)) n FROM {name}_y GROUP BY u),
    {name}_d AS (SELECT a.u, b.u v, sum(a.y * b.y) dot FROM {name}_y a JOIN {name}_y b ON a.i = b.i AND a.u <> b.u WHERE a.u IN ({asked}) GROUP BY a.u, b.u),
    {name} AS (SELECT d.u, d.v, {div('dot', 'round(x.n * y.n, 12)')} AS sim FROM {name}_d d JOIN {name}_n x ON x.u = d.u JOIN {name}_n y ON y.u = d.v)"""


L = "WITH " + LAYERED + GRAPH
LP = L + pruned(K_LAYERED)
LX = LP + paths("src", "tgt")
PRED = f"""SELECT u AS "user", i AS item, {r6('pred')} AS pred, sup AS support, fb AS fallback FROM p"""
PAIR = "a AS item_a, b AS item_b, da AS dom_a, db AS dom_b"
EDGE = f"i AS item, j AS nbr, di AS dom, dj AS nbr_dom, ti AS tier, tj AS nbr_tier, {r6('sim')} AS sim, agree, {r6('an')} AS agree_norm"
TRAIL = "array_to_string(tr, '>')"
OWN = "own AS (SELECT u, i, s, step, max(step) OVER (PARTITION BY u) top FROM r WHERE dom = 'tgt')"

ORACLES: dict[str, str] = {
    "user_means": L + f"""SELECT u AS "user", n, total AS sum_stars, {r6('m')} AS mean FROM um""",
    "item_means": L + f"SELECT i AS item, dom AS domain, n, total AS sum_stars, {r6('m')} AS mean, {r6('norm')} AS norm FROM im",
    "pair_stats": L + f"SELECT {PAIR}, {r6('dot')} AS dot, nc AS n_common, agree FROM pr",
    "adjusted_cosine": L + f"SELECT {PAIR}, {r6('sim')} AS sim FROM pr",
    "cosine_items": L + f"SELECT {PAIR}, {r6(div('xy', 'ra * rb'))} AS sim FROM pr",
    "pearson_items": L + f"SELECT {PAIR}, {r6(div('nc * xy - sx * sy', '(sqrt(nc * xx - sx * sx) * sqrt(nc * yy - sy * sy))'))} AS sim FROM pr",
    "homogeneous_pairs": L + f"SELECT a AS item_a, b AS item_b, da AS dom_a, {r6('sim')} AS sim FROM pr WHERE da = db",
    "heterogeneous_pairs": L + f"SELECT {PAIR}, {r6('sim')} AS sim FROM pr WHERE da <> db",
    "agreement": L + "SELECT a AS item_a, b AS item_b, agree FROM pr",
    "agreement_norm": L + f"SELECT a AS item_a, b AS item_b, agree, {r6('an')} AS agree_norm FROM pr",
    "bridge_items": L + "SELECT i AS item, dom AS domain FROM bb",
    "item_tiers": L + "SELECT i AS item, dom AS domain, tier FROM tier",
    "tier_counts": L + "SELECT dom AS domain, tier, count(*) AS n_items FROM tier GROUP BY dom, tier",
    "pruned_edges": LP + f"SELECT {EDGE} FROM pe",
    "pruned_edges_either": LP + f"SELECT {EDGE} FROM le e WHERE EXISTS (FROM pe x WHERE (x.i = e.i AND x.j = e.j) OR (x.i = e.j AND x.j = e.i))",
    "pruned_edges_mutual": LP + f"SELECT {EDGE} FROM pe e WHERE EXISTS (FROM pe x WHERE x.i = e.j AND x.j = e.i)",
    "paths_bb_bb": LX + f"SELECT h AS head, t AS tail, hops, {r6('ws / w')} AS score, {r6('c')} AS cert FROM ps WHERE hops = 1",
    "paths_nb_bb": LX + f"SELECT h AS head, t AS tail, hops, {r6('ws / w')} AS score, {r6('c')} AS cert FROM ps WHERE h IN (SELECT i FROM tier WHERE tier = 'NB') AND t IN (SELECT i FROM bb)",
    "paths_all": LX + f"SELECT h AS head, t AS tail, hops, {TRAIL} AS trail FROM ps",
    "path_scores": LX + f"SELECT {TRAIL} AS trail, {r6('ws / w')} AS score, {r6('c')} AS cert FROM ps",
    "path_sim": LX + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim, {r6('ct')} AS cert_total, n AS n_paths FROM cs",
    "path_sim_direct": LX + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim, {r6('ct')} AS cert_total, n AS n_paths, direct FROM cd",
    "path_sim_unweighted": LX + f"SELECT h AS src_item, t AS tgt_item, {r6('round(avg(ws / w), 9)')} AS path_sim, count(*) AS n_paths FROM ps WHERE c > 0 GROUP BY h, t",
    "path_sim_staged": LP + paths("src", "tgt", K_LAYERED) + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim, {r6('ct')} AS cert_total, n AS n_paths FROM cs",
    "intra_domain_ext": LP + paths("src", "tgt", K_LAYERED) + f"SELECT h AS head, m AS tail, hops, {r6('ws / w')} AS sim, {r6('c')} AS cert FROM hs WHERE hops > 0",
    "mapping_completed": LX + """SELECT h AS src_item, t AS tgt_item, false AS fallback FROM mp WHERE rk = 1 UNION ALL
        SELECT i, (SELECT i FROM im WHERE dom = 'tgt' ORDER BY n DESC, i LIMIT 1), true FROM tier WHERE dom = 'src' AND i NOT IN (SELECT h FROM mp)""",
    "user_neighbours": L + "," + user_sim("us", "r", "SELECT u FROM r") + f"SELECT u, v, {r6('sim')} AS sim, row_number() OVER (PARTITION BY u ORDER BY us.sim DESC, v)::INTEGER AS rank FROM us QUALIFY rank <= {K_LAYERED}",
    "user_cf_predict": L + "," + user_sim("us", "r", "SELECT u FROM r") + "," + user_sums("us", "r", "r", K_LAYERED) + PRED,
    "user_cf_predict_filled": L + "," + user_sim("us", "r", "SELECT u FROM r") + "," + user_sums("us", "r", "r", K_LAYERED, True) + PRED,
    "item_neighbours": L + f"SELECT i AS item, j AS nbr, {r6('sim')} AS sim, row_number() OVER (PARTITION BY i ORDER BY ed.sim DESC, j)::INTEGER AS rank FROM ed QUALIFY rank <= {K_LAYERED}",
    "item_cf_predict": L + predicting(K_LAYERED, "tgt") + "," + OWN + "," + sums("nb", "own") + PRED,
    "item_cf_predict_filled": L + predicting(K_LAYERED, "tgt") + "," + OWN + "," + sums("nb", "own", True) + PRED,
    "temporal_predict": L + predicting(K_LAYERED, "tgt") + "," + OWN + "," + sums("nb", "own", factor="exp(0.1 * (f.step - f.top))") + PRED,
    "top_n_unseen": L + predicting(K_LAYERED, "tgt") + "," + OWN + "," + sums("nb", "own") + f"""
        SELECT u AS "user", i AS item, {r6('pred')} AS pred, row_number() OVER (PARTITION BY u ORDER BY round(p.pred, 9) DESC, i)::INTEGER AS rank
        FROM p WHERE NOT EXISTS (FROM r WHERE r.u = p.u AND r.i = p.i) QUALIFY rank <= 10""",
    "best_replacement": LX + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim, rk::INTEGER AS rank FROM mp WHERE rk = 1",
    "top_m_replacements": LX + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim, rk::INTEGER AS rank FROM mp WHERE rk <= 3",
    "unmapped_items": LX + "SELECT DISTINCT i AS src_item FROM tier WHERE dom = 'src' AND i NOT IN (SELECT h FROM mp)",
    "mapped_profile": LX + f"""SELECT u AS "user", i AS item, 'tgt' AS domain, {r6('s')} AS stars, step, 'mapped' AS origin FROM pf""",
    "mapped_profile_latest": LX + f"""SELECT u AS "user", t AS item, 'tgt' AS domain, {r6('arg_max(s::DOUBLE, step::BIGINT * 1000000000 + r.i)')} AS stars, max(step) AS step, 'mapped' AS origin
        FROM r JOIN mp ON mp.h = r.i AND rk = 1 WHERE dom = 'src' GROUP BY u, t""",
    "mapped_profile_appended": LX + f"""SELECT u AS "user", i AS item, 'tgt' AS domain, {r6('s::DOUBLE')} AS stars, step, 'native' AS origin FROM r WHERE dom = 'tgt' AND u IN (SELECT u FROM pf)
        UNION ALL SELECT u, i, 'tgt', {r6('s')}, step, 'mapped' FROM pf WHERE NOT EXISTS (FROM r WHERE r.u = pf.u AND r.i = pf.i)""",
    "hetero_gain": " UNION ALL ".join(f"SELECT * FROM ({L}{pruned(k)}{paths('src', 'tgt')} SELECT {k}::INTEGER AS k, (SELECT count(*) FROM pr WHERE da <> db) AS n_direct, (SELECT count(*) FROM cd) AS n_with_paths)" for k in (K_LAYERED, K_DENSE)),
    "stage_counts": LX + f"SELECT (SELECT count(*) FROM tier) AS n_items, (SELECT count(*) FROM pr) AS n_pairs, (SELECT count(*) FROM pe) AS n_edges_kept, (SELECT count(*) FROM ps) AS n_paths, 2 * {K_LAYERED} * (SELECT count(*) FROM tier) AS edge_limit",
    "path_sim_all_pairs": LX + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim, {r6('ct')} AS cert_total, n AS n_paths, 'src>tgt' AS direction FROM cs UNION ALL SELECT * FROM (" + LP + paths("tgt", "src") + f"SELECT h, t, {r6('v')}, {r6('ct')}, n, 'tgt>src' FROM cs)",
    "split_cold_start": "WITH " + SPLIT + """ SELECT u AS "user", i AS item, s AS stars, CASE WHEN dom = 'tgt' AND u IN (FROM test) THEN 'hidden' ELSE 'train' END AS part FROM seen""",
    "split_sparse": "WITH " + view(5, None) + """,
        who AS (SELECT u FROM seen WHERE (u // 5) % 5 = 0 GROUP BY u HAVING count(*) FILTER (WHERE dom = 'tgt') >= 10 AND count(*) FILTER (WHERE dom = 'src') >= 10)
        SELECT u AS "user", i AS item, s AS stars, CASE WHEN dom = 'src' OR u NOT IN (FROM who) THEN 'train' WHEN row_number() OVER (PARTITION BY u, dom ORDER BY ts, i) <= 3 THEN 'visible_aux' ELSE 'hidden' END AS part FROM seen""",
    "genre_counts": """SELECT genre, count(*) AS n_items, row_number() OVER (ORDER BY count(*) DESC, genre)::INTEGER AS rank, (row_number() OVER (ORDER BY count(*) DESC, genre) % 2)::INTEGER AS sub
        FROM (SELECT DISTINCT p_partkey, unnest(string_split(p_name, ' ')) AS genre FROM part) GROUP BY genre""",
    "genre_split": """WITH g AS (SELECT DISTINCT p_partkey AS item, unnest(string_split(p_name, ' ')) AS genre FROM part),
        o AS (SELECT genre, row_number() OVER (ORDER BY count(*) DESC, genre) % 2 AS sub FROM g GROUP BY genre)
        SELECT item, CASE WHEN sum(sub) * 2 >= count(*) THEN 'src' ELSE 'tgt' END AS domain FROM g JOIN o USING (genre) GROUP BY item""",
    "lookup_items": LX + f""", hit AS (SELECT p_partkey AS i FROM part WHERE lower(p_name) LIKE '%red%'),
        every AS (SELECT i, j, sim v, 'same' AS kind FROM ed WHERE di = dj AND i IN (FROM hit) UNION ALL SELECT h, t, v, 'cross' FROM cd WHERE h IN (FROM hit))
        SELECT i AS item, j AS nbr, {r6('v')} AS value, kind, row_number() OVER (PARTITION BY i, kind ORDER BY v DESC, j)::INTEGER AS rank FROM every QUALIFY rank <= 5""",
}

ORACLES["op_sql_methods"] = LX + """, x AS (SELECT h, t, v FROM cd), e AS (SELECT DISTINCT i FROM ed)
    SELECT tier, count(DISTINCT x.h) AS n_items, count(*) AS n_pairs, round(avg(x.v), 6) + 0.0 AS mean_sim, count(DISTINCT pf.u) AS n_users, count(DISTINCT mp.t) AS n_standins, max(r.s) AS top
    FROM x JOIN tier ON tier.i = x.h JOIN mp ON mp.h = x.h AND rk = 1 JOIN pf ON pf.i = mp.t JOIN r ON r.i = x.h JOIN e ON e.i = x.h GROUP BY tier"""

# Stand-ins by the exponential mechanism.
GUMBEL = f"-ln(-ln({uniform(repr(SEED), repr('standin'), 'h', 't')}))"
DRAWN = f", pm AS (SELECT h, t, v, row_number() OVER (PARTITION BY h ORDER BY round({EPS} * v / 4.0 + {GUMBEL}, 12) DESC, t DESC) rk FROM cd)"
PROBS = f", pq AS (SELECT h, t, v, exp({EPS} * v / 4.0) / sum(exp({EPS} * v / 4.0)) OVER (PARTITION BY h) q FROM cd)"
ORACLES |= {
    "private_replacement": LX + DRAWN + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim FROM pm WHERE rk = 1",
    "replacement_probs": LX + PROBS + f"SELECT h AS src_item, t AS tgt_item, {r6('v')} AS path_sim, {r6('q')} AS prob FROM pq",
    "private_replacement_cdf": LX + PROBS + f""", run AS (SELECT h, t, v, sum(q) OVER (PARTITION BY h ORDER BY t) c FROM pq)
        SELECT h AS src_item, min(t) AS tgt_item, {r6('arg_min(v, t)')} AS path_sim FROM run WHERE c >= {uniform(repr(SEED), repr('cdf'), 'h')} - 1e-12 GROUP BY h""",
    "mapped_profile_private": LX + DRAWN + f"""SELECT u AS "user", t AS item, 'tgt' AS domain, {r6('avg(s)')} AS stars, max(step) AS step, 'mapped' AS origin
        FROM r JOIN pm ON pm.h = r.i AND rk = 1 WHERE dom = 'src' GROUP BY u, t""",
}

# Sensitivity, width, private neighbours.
LEFT = """, cz AS (SELECT a.i a, b.i b, a.dom da, b.dom db, a.z za, b.z zb FROM rz a JOIN rz b ON a.u = b.u AND a.i < b.i),
    lo AS (SELECT cz.*, pr.dot, pr.sim, round(sqrt(greatest(0.0, round(norm_a ** 2 - za ** 2, 9))) * sqrt(greatest(0.0, round(norm_b ** 2 - zb ** 2, 9))), 9) f FROM cz JOIN pr ON pr.a = cz.a AND pr.b = cz.b),
    lz AS (SELECT *, CASE WHEN f = 0 THEN 1.0 ELSE f END g FROM lo)"""
EXACT_SS = LEFT + ", ss AS (SELECT a, b, da, db, round(max(CASE WHEN f = 0 THEN abs(sim) ELSE abs((dot - za * zb) / g - sim) END), 9) + 0.0 ss FROM lz GROUP BY a, b, da, db)"


def numbers(name: str, column: str, values: tuple, kind: str = "DOUBLE") -> str:
    return f", {name} AS (SELECT unnest([{', '.join(map(str, values))}])::{kind} {column})"


def drawing(eps2: tuple, ks: tuple, purpose: str = "nbr", noise: str = "lap") -> str:
    """From candidates c0(i, j, sim, ss, un): widths k2, truncated sc, draws dr, noisy neighbours pn, for every eps2 and k."""
    return numbers("g2", "eps2", eps2) + numbers("gk", "k", ks, "INTEGER") + f""",
    c1 AS (SELECT *, row_number() OVER (PARTITION BY i ORDER BY sim DESC, j) rk FROM c0),
    k1 AS (SELECT i, k, min(sim) FILTER (WHERE rk <= k) kth, max(ss) sm, max(un) v FROM c1, gk GROUP BY i, k),
    k2 AS (SELECT i, k, eps2, kth, round(least(kth, 4.0 * k * sm / eps2 * greatest(0.0, ln(k * greatest(1, v - k) / {RHO}))), 9) w FROM k1, g2),
    sc AS (SELECT c1.*, k, eps2, kth, w, greatest(sim, round(kth - w, 9)) trunc, sim >= round(kth - w, 9) AS above FROM c1 JOIN k2 USING (i)),
    dr AS (SELECT *, row_number() OVER (PARTITION BY i, k, eps2 ORDER BY round(eps2 * trunc / (4.0 * k * greatest(ss, 1e-6)) - ln(-ln({uniform(repr(SEED), repr(purpose), 'i', 'j')})), 9) DESC, j) dk FROM sc),
    pn AS (SELECT i, j, k, eps2, dk, sim + -(2 * greatest(ss, 1e-6) / eps2) * sign(uu - 0.5) * ln(1 - 2 * abs(uu - 0.5)) AS sim
           FROM (SELECT *, {uniform(repr(SEED), repr(noise), 'i', 'j')} uu FROM dr WHERE dk <= k))"""


ITEM_CANDIDATES = EXACT_SS + """,
    c00 AS (SELECT pr.a i, pr.b j, pr.da di, pr.db dj, sim, ss.ss, na + nb - nc un FROM pr JOIN ss ON ss.a = pr.a AND ss.b = pr.b
           UNION ALL SELECT pr.b, pr.a, pr.db, pr.da, sim, ss.ss, na + nb - nc FROM pr JOIN ss ON ss.a = pr.a AND ss.b = pr.b),
    c0 AS (SELECT i, j, sim, ss, un FROM c00 WHERE di = 'tgt' AND dj = 'tgt')"""
SCORED = ITEM_CANDIDATES + drawing((EPS2,), (K_LAYERED,))


def user_candidates(rated: str, asked: str | None = None) -> str:
    """Pairs of users with similarity and sensitivity, as candidates; with ``asked`` from these to others."""
    only = f"WHERE a.u IN ({asked}) AND b.u NOT IN ({asked})" if asked else ""
    return f""",
    ux AS (SELECT g.u, g.i, g.s - x.m y FROM {rated} g JOIN (SELECT i, avg(s) m FROM {rated} GROUP BY i) x ON x.i = g.i),
    uw AS (SELECT u, sqrt(sum(y * y)) n, count(*) many FROM ux GROUP BY u),
    uc AS (SELECT a.u, b.u v, a.y za, b.y zb FROM ux a JOIN ux b ON a.i = b.i AND a.u <> b.u {only}),
    ud AS (SELECT u, v, sum(za * zb) dot, count(*) both_n FROM uc GROUP BY u, v),
    uv AS (SELECT ud.*, x.n norm_a, y.n norm_b, x.many na, y.many nb, {div('dot', 'round(x.n * y.n, 12)')} AS sim FROM ud JOIN uw x ON x.u = ud.u JOIN uw y ON y.u = ud.v),
    ul AS (SELECT uc.*, dot, sim, round(sqrt(greatest(0.0, round(norm_a ** 2 - za ** 2, 9))) * sqrt(greatest(0.0, round(norm_b ** 2 - zb ** 2, 9))), 9) f FROM uc JOIN uv USING (u, v)),
    us AS (SELECT u, v, round(max(CASE WHEN f = 0 THEN abs(sim) ELSE abs((dot - za * zb) / f - sim) END), 9) + 0.0 ss FROM ul GROUP BY u, v),
    c0 AS (SELECT u i, v j, sim, ss, na + nb - both_n un FROM uv JOIN us USING (u, v))"""


ORACLES |= {
    "sensitivity": L + LEFT + f"SELECT {PAIR}, {r6('round(max(CASE WHEN f = 0 THEN abs(sim) ELSE greatest(za * zb / g, dot / g - sim) END), 9)')} AS ss FROM lz GROUP BY a, b, da, db",
    "sensitivity_exact": L + EXACT_SS + f"SELECT {PAIR}, {r6('ss')} AS ss FROM ss",
    "truncation_width": L + SCORED + f"SELECT i AS item, {r6('kth')} AS kth, {r6('w')} AS w FROM k2",
    "truncated_sim": L + SCORED + f"SELECT i AS item, j AS nbr, {r6('sim')} AS sim, {r6('trunc')} AS trunc FROM sc",
    "neighbour_classes": L + SCORED + "SELECT i AS item, j AS nbr, above FROM sc",
    "quality_bounds": L + SCORED + f"SELECT i AS item, {r6('kth - w')} AS lower, {r6('kth + w')} AS upper FROM k2",
    "private_neighbours": L + SCORED + f"SELECT i AS item, j AS nbr, above, dk::INTEGER AS rank FROM dr WHERE dk <= {K_LAYERED}",
    "neighbour_quality": L + SCORED + f"""SELECT count(*) FILTER (WHERE dk <= {K_LAYERED}) AS n_chosen, count(*) FILTER (WHERE dk <= {K_LAYERED} AND above) AS n_chosen_above,
        count(*) FILTER (WHERE sim > round(kth + w, 9)) AS n_sure, count(*) FILTER (WHERE sim > round(kth + w, 9) AND dk <= {K_LAYERED}) AS n_sure_chosen FROM dr""",
    "user_sensitivity": L + user_candidates("r") + f"SELECT u, v, {r6('ss')} AS ss FROM us",
    "private_user_neighbours": L + user_candidates("r") + drawing((0.3,), (K_LAYERED,), "user", "ulap") + f"SELECT i AS u, j AS v, {r6('sim')} AS sim, dk::INTEGER AS rank FROM pn",
    "private_item_pred": L + SCORED + "," + OWN + "," + sums("pn", "own") + PRED,
    "private_temporal_pred": L + SCORED + "," + OWN + "," + sums("pn", "own", factor="exp(0.1 * (f.step - f.top))") + PRED,
}

# The dense view with a cold-start split, or another.
PLAIN = """, fp AS (SELECT u, i, s::DOUBLE s, step FROM r WHERE dom = 'tgt' AND u IN (SELECT u FROM pf WHERE u IN (FROM test))
    UNION ALL SELECT u, i, s, step FROM pf WHERE u IN (FROM test) AND NOT EXISTS (FROM r WHERE r.u = pf.u AND r.i = pf.i AND r.dom = 'tgt'))"""
TGT = ", tr AS (SELECT * FROM r WHERE dom = 'tgt'), sr AS (SELECT * FROM r WHERE dom = 'src')"
HIT = f"""SELECT p.u AS "user", p.i AS item, {r6('pred')} AS pred, fb AS fallback FROM p JOIN hidden USING (u, i)"""


def merged(profile: str, name: str) -> str:
    return f", {name} AS (SELECT u, i, s::DOUBLE s FROM r WHERE dom = 'tgt' AND u NOT IN (FROM test) UNION ALL SELECT u, i, s FROM {profile})"


def drawn_profile(eps: tuple) -> str:
    """Private profiles fq for every eps."""
    return numbers("g1", "eps", eps) + f""",
    pm AS (SELECT h, t, eps FROM cd, g1 QUALIFY row_number() OVER (PARTITION BY h, eps ORDER BY round(eps * v / 4.0 + {GUMBEL}, 12) DESC, t DESC) = 1),
    qf AS (SELECT u, t i, eps, avg(s) s, max(step) step FROM r JOIN pm ON pm.h = r.i WHERE dom = 'src' AND u IN (FROM test) GROUP BY u, t, eps),
    fq AS (SELECT u, i, s::DOUBLE s, step, eps FROM r JOIN (SELECT DISTINCT u, eps FROM qf) USING (u) WHERE dom = 'tgt'
           UNION ALL SELECT u, i, s, step, eps FROM qf WHERE NOT EXISTS (FROM r WHERE r.u = qf.u AND r.i = qf.i AND r.dom = 'tgt'))"""


def swapped(sql: str) -> str:
    """The same with the domains in each other's place."""
    return sql.replace("'tgt'", "'?'").replace("'src'", "'tgt'").replace("'?'", "'src'")


def common(split: str, path_k: int = K_DENSE, turn: bool = False) -> str:
    """What the methods share. ``turn``: from the target domain to the source domain."""
    shared = pruned(path_k) + paths("src", "tgt", path_k)
    return "WITH " + split + GRAPH + (swapped(shared) if turn else shared)


def tails(k: int = K_DENSE, turn: bool = False) -> dict[str, str]:
    """For each method what follows ``common`` up to its predictions p(u, i, pred, fb)."""
    near = predicting(k, "tgt")
    chains = {
        "plain_item_pred": near + PLAIN + "," + sums("nb", "fp"),
        "plain_user_pred": PLAIN + merged("fp", "both_r") + "," + user_sim("us", "both_r", "FROM test") + ", ut AS (SELECT * FROM us WHERE v NOT IN (FROM test))," + user_sums("ut", "both_r", "fp", k),
        "private_item_engine": drawn_profile((0.3,)) + ITEM_CANDIDATES + drawing((0.8,), (k,)) + "," + sums("pn", "fq"),
        "private_user_engine": drawn_profile((0.6,)) + merged("fq", "both_r") + user_candidates("both_r", "FROM test") + drawing((0.3,), (k,), "user", "ulap") + ", ut AS (SELECT i u, j v, sim FROM pn)," + user_sums("ut", "both_r", "fq", k),
        "base_item_avg": ", p AS (SELECT hidden.u, hidden.i, im.m pred, NULL::VARCHAR fb FROM hidden JOIN im USING (i))",
        "base_user_avg": ", p AS (SELECT hidden.u, hidden.i, um.m pred, NULL::VARCHAR fb FROM hidden JOIN um USING (u))",
        "base_item_knn_linked": f", ln AS (SELECT i, j, sim, row_number() OVER (PARTITION BY i ORDER BY sim DESC, j) rk FROM ed QUALIFY rk <= {k}), mine AS (SELECT * FROM r WHERE u IN (FROM test))," + sums("ln", "mine"),
        "base_item_knn_single": near + ", mine AS (SELECT * FROM r WHERE u IN (FROM test) AND dom = 'tgt')," + sums("nb", "mine"),
        "base_remote_user": TGT + "," + user_sim("us", "sr", "FROM test") + ", ut AS (SELECT * FROM us WHERE v IN (SELECT u FROM tr))," + user_sums("ut", "tr", "sr", k),
        "base_merged_user": TGT + "," + user_sim("x1", "sr", "FROM test") + "," + user_sim("x2", "tr", "FROM test") + ", ut AS (SELECT u, v, round(avg(sim), 9) + 0.0 sim FROM (FROM x1 UNION ALL FROM x2) WHERE v IN (SELECT u FROM tr) GROUP BY u, v)," + user_sums("ut", "tr", "r", k),
    }
    return {n: swapped(c) if turn else c for n, c in chains.items()}


def named(tail: str, suffix: str) -> str:
    """The tail's tables under names of their own, so that several stand in one query."""
    for n in set(re.findall(r"(\w+) AS \(", tail)):
        tail = re.sub(rf"\b{n}\b", f"{n}_{suffix}", tail)
    return tail


MEASURES = f"""count(*) AS n_pred, {r6('avg((p.pred IS NOT NULL AND p.fb IS NULL)::INTEGER)')} AS coverage,
        {r6('avg(abs(greatest(1.0, least(5.0, coalesce(p.pred, im.m, 3.0))) - h.s))')} AS mae"""


def errors(*lead: str, grids: tuple[tuple[str, str], ...] = (), p: str = "p") -> str:
    """A row of measures, or one for each setting of the grids (table, column)."""
    cols = ", ".join([*lead, *(f"{t}.{c}" for t, c in grids), MEASURES])
    same = "".join(f" AND p.{c} = {t}.{c}" for t, c in grids)
    group = f"GROUP BY {', '.join(f'{t}.{c}' for t, c in grids)}" if grids else ""
    return f" SELECT {cols} FROM hidden h {''.join(f'CROSS JOIN {t} ' for t, _ in grids)} LEFT JOIN {p} p ON p.u = h.u AND p.i = h.i{same} LEFT JOIN im ON im.i = h.i {group}"


def swept(nbrs: str, prof: str, by: str, factor: str = "1.0") -> str:
    """Item-based predictions of the hidden ratings for every setting ``by``, columns of neighbours and profiles."""
    return f""",
    s0 AS (SELECT {by}, f.u, n.i, sum(n.sim * (f.s - q.m) * {factor}) up, sum(abs(n.sim) * {factor}) down
           FROM hidden hh JOIN {nbrs} n ON n.i = hh.i JOIN {prof} f ON f.u = hh.u AND f.i = n.j JOIN im q ON q.i = n.j GROUP BY {by}, f.u, n.i),
    p AS (SELECT {by}, s0.u, s0.i, im.m + CASE WHEN round(down, 9) = 0 THEN 0 ELSE up / CASE WHEN round(down, 9) = 0 THEN 1 ELSE down END END pred, CASE WHEN round(down, 9) = 0 THEN 'item_mean' END fb FROM s0 JOIN im ON im.i = s0.i)"""


def union(queries: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({q})" for q in queries)


def reported(start: str, each: dict[str, tuple[str, tuple[str, ...]]]) -> str:
    """One query with a row for each: by a suffix, a method's tail and the columns that lead its row."""
    rows = [errors(*lead, p=f"p_{x}") for x, (_, lead) in each.items()]
    return start + "".join(named(tail, x) for x, (tail, _) in each.items()) + " UNION ALL ".join(rows)


def methods(names: tuple[str, ...], *more: str) -> dict[str, tuple[str, tuple[str, ...]]]:
    of = tails()
    return {f"m{n}": (of[name], (f"{name!r} AS method", *more)) for n, name in enumerate(names)}


ORACLES |= {n: common(COLD) + t + HIT for n, t in tails().items()}
ORACLES["base_item_knn_single"] = common(visible(3)) + tails()["base_item_knn_single"] + HIT
ORACLES["mae_report"] = reported(common(COLD), methods(EXACT))
ORACLES["coverage"] = f"SELECT method, coverage FROM ({ORACLES['mae_report']})"
ORACLES["mae_by_overlap"] = union([reported(common(overlapping(x)), methods(OVERLAP_METHODS, f"{x}::INTEGER AS share")) for x in SHARES])
ORACLES["mae_by_profile_size"] = union([reported(common(visible(x)), methods(SIZE_METHODS, f"{x}::INTEGER AS aux")) for x in AUX])

DX = common(COLD) + predicting(K_DENSE, "tgt")
AGED = numbers("al", "alpha", ALPHAS) + ", aged AS (SELECT *, max(step) OVER (PARTITION BY u) top FROM {0}), fa AS (SELECT * FROM aged, al)"
DECAY = "exp(alpha * (f.step - f.top))"
ORACLES["mae_by_alpha"] = union([
    DX + PLAIN + AGED.format("fp") + swept("nb", "fa", "alpha", DECAY) + errors("'plain_item_pred' AS method", grids=(("al", "alpha"),)),
    DX + drawn_profile((0.3,)) + AGED.format("fq") + ITEM_CANDIDATES + drawing((0.8,), (K_DENSE,)) + swept("pn", "fa", "alpha", DECAY) + errors("'private_item_engine' AS method", grids=(("al", "alpha"),)),
])
ORACLES["mae_by_budget_item"] = DX + drawn_profile(EPSILONS) + ITEM_CANDIDATES + drawing(EPSILONS, (K_DENSE,)) + swept("pn", "fq", "eps, eps2") + errors(grids=(("g1", "eps"), ("g2", "eps2")))


def swept_users(eps: float) -> str:
    """The private user-based engine for every eps2."""
    return DX + drawn_profile((eps,)) + merged("fq", "both_r") + user_candidates("both_r", "FROM test") + drawing(EPSILONS, (K_DENSE,), "user", "ulap") + """,
    vm AS (SELECT u, avg(s) m FROM both_r GROUP BY u), ou AS (SELECT u, avg(s) m FROM fq GROUP BY u),
    s0 AS (SELECT n.eps2, n.i u, g.i, sum(n.sim * (g.s - vm.m)) up, sum(abs(n.sim)) down FROM pn n JOIN both_r g ON g.u = n.j JOIN vm ON vm.u = n.j GROUP BY n.eps2, n.i, g.i),
    p AS (SELECT eps2, s0.u, s0.i, ou.m + CASE WHEN round(down, 9) = 0 THEN 0 ELSE up / CASE WHEN round(down, 9) = 0 THEN 1 ELSE down END END pred, CASE WHEN round(down, 9) = 0 THEN 'user_mean' END fb FROM s0 JOIN ou ON ou.u = s0.u)""" + errors(f"{eps}::DOUBLE AS eps", grids=(("g2", "eps2"),))


ORACLES["mae_by_budget_user"] = union([swept_users(x) for x in EPSILONS])


K_METHODS = ("plain_item_pred", "private_item_engine", "plain_user_pred", "private_user_engine", "base_item_knn_linked", "base_remote_user", "base_item_avg")


def by_k(tgt: str, direction: str) -> str:
    """For each method and k a tail of its own, unlike the engine's one table for all k."""
    each = {f"k{k}m{n}": (tails(k, tgt == "src")[name], (f"'{direction}' AS direction", f"{name!r} AS method", f"{k}::INTEGER AS k")) for k in KS for n, name in enumerate(K_METHODS)}
    return reported(common(cold(tgt), max(KS), tgt == "src"), each)


ORACLES["mae_by_k"] = union([by_k("tgt", "src>tgt"), by_k("src", "tgt>src")])


def costs(name: str, where: str) -> str:
    return f"""WITH {view(5, None)}, x AS (SELECT * FROM seen {where}) SELECT '{name}' AS setting, count(DISTINCT u) AS n_users, count(DISTINCT i) AS n_items, count(*) AS n_ratings,
        (SELECT count(*) FROM x a JOIN x b ON a.u = b.u AND a.i < b.i) AS item_pair_rows, (SELECT count(*) FROM x a JOIN x b ON a.i = b.i AND a.u < b.u) AS user_pair_rows FROM x"""


ORACLES["cost_user_vs_item"] = union([costs("all", ""), costs("few items", "WHERE i % 20 = 0"), costs("few users", "WHERE u % 20 = 0")])
ORACLES |= op_queries.ORACLES
