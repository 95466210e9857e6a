"""SQL that recomputes every registered query from the given tables (set recursion, no maintenance)."""

from __future__ import annotations

BATCHES = (50, 100, 150, 200, 250)
D, K = 10**13, 10**11


def closure_of(arcs: str, name: str = "tc") -> str:
    """A recursive set closure of a view of arcs."""
    return f"{name}(src, dst) AS (SELECT src, dst FROM {arcs} UNION SELECT t.src, a.dst FROM {name} t JOIN {arcs} a ON t.dst = a.src)"


def _with(*ctes: str, select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(ctes) + "\n" + select


# --- commerce -------------------------------------------------------------

_COM = f"""
service AS (
  SELECT {K}::BIGINT + n_regionkey AS src, {2 * K}::BIGINT + n_nationkey AS dst FROM nation
  UNION SELECT {2 * K}::BIGINT + c_nationkey, {3 * K}::BIGINT + c_custkey FROM customer),
o AS (SELECT *, CAST(substr(o_orderpriority, 1, 1) AS BIGINT) AS d FROM orders),
declared AS (SELECT {3 * K}::BIGINT + o_custkey AS src, d * {D} + {4 * K} + o_orderkey AS dst, o_orderkey, o_orderstatus FROM o),
domain_arcs AS (SELECT DISTINCT d * {D} + {4 * K} + o_orderkey AS src, d * {D} + {5 * K} + l_partkey AS dst FROM lineitem JOIN o ON l_orderkey = o_orderkey)"""


def _com(cross: str, select: str, extra: str = "") -> str:
    """``cross``: the condition or query of the cross arcs in force."""
    return _with(
        _COM,
        f"cross_arcs AS ({cross})",
        "exposed_arcs AS (SELECT src, dst FROM service UNION SELECT src, dst FROM cross_arcs UNION SELECT src, dst FROM domain_arcs WHERE src IN (SELECT dst FROM cross_arcs))",
        closure_of("exposed_arcs"),
        select=extra + select,
    )


_OPEN = "SELECT src, dst FROM declared WHERE o_orderstatus <> 'P'"
_PRINT = "SELECT src, count(*) AS reached, sum(dst % 1000003)::BIGINT AS total FROM {} GROUP BY src"


def _dom(c):
    return f"CAST({c} // {D} AS INTEGER)"


def _kind(c):
    return f"CAST(({c} % {D}) // {K} AS INTEGER)"


_REQUESTS = f"""asked AS (SELECT event_id, ts, event_type, user_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events WHERE event_type IN ('click', 'view')),
req AS (SELECT a.event_id, a.ts, {3 * K}::BIGINT + a.user_id AS src, o.d * {D} + {4 * K} + a.k AS dst FROM asked a JOIN o ON o.o_orderkey = a.k),
decided AS (SELECT r.*, t.src IS NOT NULL AS allowed FROM req r LEFT JOIN tc t ON t.src = r.src AND t.dst = r.dst)"""


def _requests(select: str) -> str:
    base = _com(_OPEN, "")
    return base.rstrip() + ",\n" + _REQUESTS + "\n" + select


def _commerce() -> dict[str, str]:
    n40 = "SELECT src, dst FROM declared WHERE o_orderstatus <> 'P' UNION SELECT src, dst FROM (SELECT * FROM declared WHERE o_orderstatus = 'P' ORDER BY o_orderkey LIMIT {})"
    gone = "SELECT src, dst FROM declared WHERE o_orderstatus <> 'P' AND o_orderkey <> (SELECT min(o_orderkey) FROM declared WHERE o_orderstatus <> 'P')"
    sizes = (
        "SELECT '{0}' AS graph, (SELECT count(*) FROM (SELECT src FROM {1} UNION SELECT dst FROM {1})) AS nodes, (SELECT count(*) FROM {1}) AS arcs, (SELECT count(*) FROM {2}) AS closure_pairs"
    )
    size_sql = _with(
        _COM,
        f"cross_arcs AS ({_OPEN})",
        "exposed_arcs AS (SELECT src, dst FROM service UNION SELECT src, dst FROM cross_arcs UNION SELECT src, dst FROM domain_arcs WHERE src IN (SELECT dst FROM cross_arcs))",
        closure_of("exposed_arcs"),
        "minimal_arcs AS (SELECT * FROM exposed_arcs a WHERE NOT EXISTS (SELECT 1 FROM tc x JOIN tc y ON x.dst = y.src WHERE x.src = a.src AND y.dst = a.dst))",
        "every_arc AS (SELECT src, dst FROM service UNION SELECT src, dst FROM cross_arcs UNION SELECT src, dst FROM domain_arcs)",
        closure_of("every_arc", "tg"),
        select=" UNION ALL ".join([sizes.format("exposed", "exposed_arcs", "tc"), sizes.format("minimal", "minimal_arcs", "tc"), sizes.format("everything", "every_arc", "tg")]),
    )
    out = {
        "com_closure_by_kind": _com(_OPEN, f"SELECT {_kind('src')} AS src_kind, {_kind('dst')} AS dst_kind, {_dom('dst')} AS domain, count(*) AS pairs FROM tc GROUP BY ALL"),
        "com_exposed_graph_size": size_sql,
        "com_hidden_roles": _com(
            _OPEN, "SELECT id FROM (SELECT src AS id FROM domain_arcs UNION SELECT dst FROM domain_arcs) WHERE id NOT IN (SELECT dst FROM cross_arcs) AND id NOT IN (SELECT dst FROM tc)"
        ),
        "com_access_batch": _requests("SELECT event_id, src, dst, allowed FROM decided"),
        "com_reach_topk": _com(_OPEN, "SELECT src, count(*) AS reached FROM tc GROUP BY src ORDER BY reached DESC, src LIMIT 25"),
        "com_shared_topk": _com(
            _OPEN,
            f"SELECT domain, rank, dst, reached_by FROM (SELECT {_dom('dst')} AS domain, dst, count(*) AS reached_by, CAST(row_number() OVER (PARTITION BY {_dom('dst')} ORDER BY count(*) DESC, dst) AS INTEGER) AS rank FROM tc GROUP BY dst) WHERE rank <= 5",
        ),
        "com_domain_matrix_cube": _com(
            _OPEN, f"SELECT {_dom('src')} AS from_domain, {_dom('dst')} AS to_domain, {_kind('dst')} AS to_kind, count(*) AS pairs FROM tc GROUP BY CUBE ({_dom('src')}, {_dom('dst')}, {_kind('dst')})"
        ),
        "com_domain_pivot": _com(_OPEN, f"SELECT {_dom('src')} AS from_domain, " + ", ".join(f"count(*) FILTER (WHERE {_dom('dst')} = {k}) AS to_{k}" for k in range(6)) + f" FROM tc GROUP BY {_dom('src')}"),
        "com_insert_cross_arc": _com(n40.format(1), _PRINT.format("tc")),
        "com_insert_cross_arc_graph": _com(n40.format(1), _PRINT.format("exposed_arcs")),
        "com_cross_batch_whole": _com("SELECT src, dst FROM declared", _PRINT.format("tc")),
        "com_delete_cross_arc": _com(gone, _PRINT.format("tc")),
        "com_insert_domain": _com(_OPEN, _PRINT.format("tc")),
        "com_masked_customers": "SELECT c_custkey, CASE WHEN c_nationkey < 3 THEN c_name WHEN c_nationkey < 13 THEN substr(c_name, 1, 3) || '***' ELSE sha256(c_name) END AS shown FROM customer",
        "com_conflicts": _com(
            _OPEN,
            f"SELECT tc.src, tc.dst FROM tc JOIN customer ON tc.src = {3 * K} + c_custkey JOIN part ON {_kind('tc.dst')} = 5 AND tc.dst % {K} = p_partkey WHERE c_mktsegment = 'MACHINERY' AND p_brand = 'Brand#1'",
        ),
        "com_shortcuts_redundant": _com(
            _OPEN,
            f"SELECT DISTINCT {3 * K} + o_custkey AS src, d * {D} + {5 * K} + l_partkey AS dst FROM lineitem JOIN o ON l_orderkey = o_orderkey WHERE o_orderstatus <> 'P' AND l_discount = 0.10",
        ),
        "com_hiding_score": _com(
            _OPEN, "SELECT d.dst AS id, (SELECT count(*) FROM domain_arcs x WHERE x.src = d.dst) + 1 AS exposes FROM declared d WHERE o_orderstatus = 'P'"
        ),
        "com_feeding_domain": _com(
            _OPEN,
            f"SELECT src, count(*) AS heads FROM (SELECT src, dst FROM cross_arcs WHERE {_dom('dst')} = 2 UNION SELECT t.src, c.dst FROM tc t JOIN cross_arcs c ON t.dst = c.src WHERE {_dom('c.dst')} = 2) GROUP BY src",
        ),
        "evt_replay_log": _com(
            f"SELECT src, dst FROM (SELECT src, dst FROM declared WHERE o_orderstatus <> 'P' EXCEPT SELECT src, dst FROM net WHERE event_type = 'error') UNION SELECT src, dst FROM net WHERE event_type = 'signup'",
            _PRINT.format("tc"),
        ).replace("cross_arcs AS (", f"""net AS (SELECT src, dst, event_type FROM (
  SELECT {3 * K}::BIGINT + e.user_id AS src, o.d * {D} + {4 * K} + o.o_orderkey AS dst, e.event_type, row_number() OVER (PARTITION BY e.user_id, o.o_orderkey ORDER BY e.ts DESC, e.event_id DESC) AS n
  FROM events e JOIN o ON o.o_orderkey = CAST(json_extract_string(e.props, '$.k') AS BIGINT) WHERE e.event_type IN ('signup', 'error')) WHERE n = 1),
cross_arcs AS (""", 1),
        "evt_refused_update": _com(_OPEN, "SELECT false AS legal, 1::BIGINT AS violations, (SELECT count(*) FROM tc) AS pairs"),
        "evt_request_decisions": _requests("SELECT allowed, count(*) AS requests FROM decided GROUP BY allowed"),
        "evt_window_counts": _requests("SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(*) FILTER (WHERE allowed) AS allowed, count(*) FILTER (WHERE NOT allowed) AS denied FROM decided GROUP BY 1"),
        "evt_session_counts": _requests(
            """, marked AS (SELECT src, ts, event_id, CASE WHEN ts - lag(ts) OVER w < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM decided WINDOW w AS (PARTITION BY src ORDER BY ts, event_id)),
numbered AS (SELECT src, sum(fresh) OVER (PARTITION BY src ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM marked),
sizes AS (SELECT src, s, count(*) AS requests FROM numbered GROUP BY src, s)
SELECT requests, count(*) AS sessions FROM sizes GROUP BY requests"""
        ),
        "evt_asof_version": """
WITH g AS (SELECT ts AS gts, max(event_id) AS version FROM events WHERE event_type = 'purchase' GROUP BY ts)
SELECT r.event_id, g.version FROM (SELECT * FROM events WHERE event_type IN ('click', 'view')) r ASOF LEFT JOIN g ON r.ts >= g.gts""",
    }
    below = f"UNION SELECT DISTINCT d * {D} + {5 * K} + l_partkey, d * {D} + {14 * K} + l_suppkey FROM lineitem JOIN o ON l_orderkey = o_orderkey"
    seen = "src IN (SELECT dst FROM cross_arcs) OR src IN (SELECT x.dst FROM domain_arcs x JOIN cross_arcs c ON x.src = c.dst)"
    out["com_supplier_closure"] = _with(
        _COM,
        f"cross_arcs AS ({_OPEN})",
        f"inner_arcs AS (SELECT src, dst FROM domain_arcs {below})",
        f"exposed_arcs AS (SELECT src, dst FROM service UNION SELECT src, dst FROM cross_arcs UNION SELECT src, dst FROM inner_arcs WHERE {seen})",
        closure_of("exposed_arcs"),
        select=f"SELECT {_kind('src')} AS src_kind, {_kind('dst')} AS dst_kind, count(*) AS pairs FROM tc GROUP BY ALL",
    )
    no3 = _com(_OPEN, _PRINT.format(f"(SELECT * FROM tc WHERE {_dom('dst')} <> 3)"))
    return out | {"com_delete_domain": no3, "com_delete_domain_core": no3}


# --- random graphs --------------------------------------------------------

_RND = """
cand AS (SELECT least(l_orderkey % 100, l_partkey % 100) AS src, greatest(l_orderkey % 100, l_partkey % 100) AS dst, min(l_orderkey) AS first
  FROM lineitem WHERE l_orderkey % 100 <> l_partkey % 100 GROUP BY 1, 2),
ranked AS (SELECT src, dst, row_number() OVER (ORDER BY first, src, dst) AS rank FROM cand),
base AS (SELECT src, dst FROM ranked WHERE rank <= 500)"""


def _rnd(arcs: str, select: str = "SELECT src, dst FROM tc", *more: str) -> str:
    return _with(_RND, f"arcs AS ({arcs})", closure_of("arcs"), *more, select=select)


def _rnd1k(most: int, nodes: int = 1000) -> str:
    return _with(_RND.replace("% 100", f"% {nodes}"), f"arcs AS (SELECT src, dst FROM ranked WHERE rank <= {most})", closure_of("arcs"), select=_PRINT.format("tc"))


def _random() -> dict[str, str]:
    upto = "SELECT src, dst FROM ranked WHERE rank <= {}"
    out = {f"rnd_closure_{n}": _rnd(upto.format(n)) for n in (500, 750)}
    out |= {f"rnd_closure_500_{m}": out["rnd_closure_500"] for m in ("seminaive", "levels")}
    out |= {f"rnd_insert_{b}": _rnd(upto.format(500 + b)) for b in BATCHES} | {f"rnd_delete_{b}": _rnd(upto.format(500 - b)) for b in BATCHES}
    out |= {f"rnd_insert_20_{p}": _rnd(upto.format(520)) for p in ("antichain", "cartesian")} | {f"rnd_delete_20_{p}": _rnd(upto.format(480)) for p in ("antichain", "cartesian")}
    out |= {"rnd_insert_4_single": _rnd(upto.format(504)), "rnd_delete_4_single": _rnd(upto.format(496)), "rnd_delete_20_whole": _rnd(upto.format(480))}
    star_in = "SELECT src, dst FROM base UNION SELECT src, dst FROM ranked WHERE rank > 500 AND rank <= 750 AND dst = (SELECT dst FROM ranked WHERE rank > 500 AND rank <= 750 GROUP BY dst ORDER BY count(*) DESC, dst LIMIT 1)"
    star_out = "SELECT src, dst FROM base WHERE dst <> (SELECT dst FROM base GROUP BY dst ORDER BY count(*) DESC, dst LIMIT 1)"
    red = "SELECT src, dst FROM arcs a WHERE {} EXISTS (SELECT 1 FROM tc x JOIN tc y ON x.dst = y.src WHERE x.src = a.src AND y.dst = a.dst)"
    r2 = _with(
        _RND,
        closure_of("base"),
        "small AS (SELECT src, dst FROM base a WHERE NOT EXISTS (SELECT 1 FROM tc x JOIN tc y ON x.dst = y.src WHERE x.src = a.src AND y.dst = a.dst))",
        "one AS (SELECT src, dst FROM (SELECT src, dst FROM ranked WHERE rank > 500 AND rank <= 750 EXCEPT SELECT src, dst FROM tc) ORDER BY src, dst LIMIT 40)",
        "wide AS (SELECT src, dst FROM small UNION SELECT src, dst FROM one)",
        closure_of("wide", "tw"),
        select="SELECT src, dst FROM wide a WHERE EXISTS (SELECT 1 FROM tw x JOIN tw y ON x.dst = y.src WHERE x.src = a.src AND y.dst = a.dst)",
    )
    layers = _with(
        _RND,
        "upd AS (SELECT src, dst FROM ranked WHERE rank > 500 AND rank <= 600)",
        "every AS (SELECT src, dst FROM ranked WHERE rank <= 600)",
        closure_of("every"),
        "follow AS (SELECT e.src, e.dst, f.src AS ts, f.dst AS td FROM upd e JOIN upd f ON e.dst = f.src OR EXISTS (SELECT 1 FROM tc WHERE tc.src = e.dst AND tc.dst = f.src))",
        "lay(src, dst, k) AS (SELECT src, dst, 0 FROM upd UNION SELECT f.ts, f.td, l.k + 1 FROM lay l JOIN follow f ON f.src = l.src AND f.dst = l.dst)",
        select="SELECT src, dst, max(k)::INTEGER AS layer FROM lay GROUP BY src, dst",
    )
    broken = _with(
        _RND,
        "upd AS (SELECT src, dst FROM ranked WHERE rank > 500 AND rank <= 520)",
        "every AS (SELECT src, dst FROM ranked WHERE rank <= 520)",
        closure_of("every"),
        "self AS (SELECT src, dst FROM tc UNION SELECT src, src FROM every UNION SELECT dst, dst FROM every)",
        "follow AS (SELECT e.src, e.dst, f.src AS ts, f.dst AS td FROM upd e JOIN self s ON s.src = e.dst JOIN upd f ON f.src = s.dst)",
        "away AS (SELECT src, dst FROM base EXCEPT SELECT src, dst FROM upd)",
        select="""SELECT DISTINCT 1 AS rule, src, dst, ts AS to_src, td AS to_dst FROM follow WHERE dst IN (SELECT dst FROM away)
UNION SELECT DISTINCT 2, f.dst, a.src, a.dst, f.ts FROM follow f JOIN self p ON p.src = f.dst JOIN away a ON a.src = p.dst JOIN self q ON q.src = a.dst AND q.dst = f.ts WHERE f.dst <> f.ts
UNION SELECT DISTINCT 3, e.src, f.dst, NULL::BIGINT, NULL::BIGINT FROM upd e JOIN upd f ON e.dst = f.src WHERE NOT EXISTS (SELECT 1 FROM upd g WHERE g.src = e.src AND g.dst = f.dst)""",
    )
    blocks = _with(
        _RND,
        "sets AS (SELECT src, list(dst ORDER BY dst) AS tos FROM ranked WHERE rank > 500 AND rank <= 750 GROUP BY src)",
        select="SELECT count(*) AS tails, len(tos) AS heads, count(*) * len(tos) AS pairs, min(src) AS first FROM sets GROUP BY tos",
    )
    pairs = "pairs AS (SELECT (i * 9)::BIGINT AS a, (i * 9 + 5)::BIGINT AS b FROM range(1, 10) t(i))"
    return out | {
        "rnd_insert_star": _rnd(star_in),
        "rnd_delete_star": _rnd(star_out),
        "rnd_replace_arcs": _rnd("SELECT src, dst FROM ranked WHERE rank <= 490 OR (rank > 500 AND rank <= 510)"),
        "rnd_redundant_arcs": _rnd("SELECT * FROM base", red.format("")),
        "rnd_reduction": _rnd("SELECT * FROM base", red.format("NOT")),
        "rnd_redundant_after_insert": r2,
        "rnd_antichain_layers": layers,
        "rnd_closed_violations": broken,
        "rnd_cartesian_blocks": blocks,
        "rnd_node_batch": _rnd("SELECT src, dst FROM base WHERE src % 10 >= 1 AND dst % 10 >= 1"),
        "rnd_insert_sql": _with(
            _RND,
            closure_of("base", "tb"),
            "arcs AS (SELECT src, dst FROM base UNION SELECT src, dst FROM (SELECT src, dst FROM (SELECT src, dst FROM ranked WHERE rank > 500 AND rank <= 750 EXCEPT SELECT src, dst FROM tb) ORDER BY src, dst LIMIT 1))",
            closure_of("arcs"),
            select="SELECT src, dst FROM tc EXCEPT SELECT src, dst FROM tb",
        ),
        "rnd_delete_sql": _with(
            _RND,
            "arcs AS (SELECT src, dst FROM ranked WHERE rank <= 499)",
            closure_of("arcs"),
            closure_of("base", "tb"),
            select="SELECT src, dst FROM tb EXCEPT SELECT src, dst FROM tc",
        ),
        **{f"rnd_nodes_out_{10 * p}": _rnd(f"SELECT src, dst FROM base WHERE src % 10 >= {p} AND dst % 10 >= {p}") for p in (3, 5)},
        **{f"rnd_nodes_in_{10 * p}": out["rnd_closure_500"] for p in (1, 3, 5)},
        "exp_core_calls": layers.replace("rank <= 600", "rank <= 520").replace(
            "SELECT src, dst, max(k)::INTEGER AS layer FROM lay GROUP BY src, dst", "SELECT 'antichain' AS policy, max(k)::BIGINT + 1 AS calls FROM lay UNION ALL SELECT 'single', count(*) FROM upd UNION ALL SELECT 'auto', 1"
        ),
        "exp_closure_sizes": _with(
            _RND,
            "sized AS (SELECT 'insert' AS op, b AS arcs, 500 + b AS most FROM (VALUES (50), (100), (150), (200), (250)) t(b) UNION ALL SELECT 'delete', b, 500 - b FROM (VALUES (50), (100), (150), (200), (250)) t(b))",
            "tc(most, src, dst) AS (SELECT most, src, dst FROM sized JOIN ranked ON rank <= most UNION SELECT t.most, t.src, a.dst FROM tc t JOIN ranked a ON t.dst = a.src AND a.rank <= t.most)",
            select="SELECT op, arcs::INTEGER AS arcs, count(*) AS pairs FROM tc JOIN sized USING (most) GROUP BY op, arcs",
        ),
        "rnd5k_insert": _rnd1k(5500, 5000),
        "rnd5k_delete": _rnd1k(4500, 5000),
        "rnd1k_closure": _rnd1k(5000),
        "rnd1k_insert": _rnd1k(5500),
        "rnd1k_delete": _rnd1k(4500),
        "rnd_co_access": _rnd("SELECT * FROM base", "SELECT DISTINCT x.src AS role, a, b FROM pairs JOIN tc x ON x.dst = a JOIN tc y ON y.src = x.src AND y.dst = b", pairs),
        "rnd_mutual_conflict": _rnd("SELECT * FROM base", "SELECT a, b FROM pairs WHERE EXISTS (SELECT 1 FROM tc WHERE (src = a AND dst = b) OR (src = b AND dst = a))", pairs),
        "cost_join_counts": "SELECT * FROM (VALUES ('delete', 7), ('insert', 2)) t(call, joins)",
        "cost_core_calls": "SELECT * FROM (VALUES ('cross_delete', true), ('cross_insert', true), ('privilege', true)) t(operation, within)",
        "cost_over_deletion": _with(
            _RND,
            closure_of("base", "tb"),
            "upd AS (SELECT src, dst FROM ranked WHERE rank = 500)",
            "arcs AS (SELECT src, dst FROM ranked WHERE rank <= 499)",
            closure_of("arcs"),
            "refl AS (SELECT src, dst FROM tb UNION SELECT src, src FROM base UNION SELECT dst, dst FROM base)",
            "sus AS (SELECT DISTINCT a.src, b.dst FROM upd u JOIN refl a ON a.dst = u.src JOIN refl b ON b.src = u.dst)",
            select="SELECT (SELECT count(*) FROM sus) AS suspects, (SELECT count(*) FROM sus JOIN tc ON tc.src = sus.src AND tc.dst = sus.dst) AS repaired",
        ),
        "fig_examples": """SELECT what, n::BIGINT AS n FROM (VALUES ('exposed_domain_arcs', 8), ('dropped_as_redundant', 1), ('closure_of_five_arcs', 7), ('closed_in_exposed', 1),
  ('closed_in_domain', 0), ('arcs_added_by_insert', 4), ('arcs_dropped_by_insert', 1), ('arcs_gone_by_delete', 6)) t(what, n)""",
    }


# --- privilege lattices ---------------------------------------------------

_LAT = f"""
used AS (SELECT CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 WHEN 'signup' THEN 4 WHEN 'view' THEN 5 END AS domain, user_id,
  bit_or(1::BIGINT << (CAST(json_extract_string(props, '$.k') AS INTEGER) // 10)) AS mask FROM events GROUP BY 1, 2),
every_role AS (SELECT domain * {D} + {6 * K} + min(user_id) AS role, mask, domain FROM used WHERE domain IS NOT NULL GROUP BY domain, mask)"""


def _lattice_sql(masks: str, *before: str) -> str:
    """The hierarchy of a query of (role, mask), as rows (src, dst, is_arc)."""
    return _with(
        _LAT,
        f"r AS (SELECT role, mask FROM every_role WHERE domain = 1)",
        *before,
        f"m AS ({masks})",
        "t AS (SELECT a.role AS src, b.role AS dst FROM m a JOIN m b ON a.mask <> b.mask AND a.mask & b.mask = b.mask AND b.mask <> 0)",
        select="SELECT src, dst, NOT EXISTS (SELECT 1 FROM t x JOIN t y ON x.dst = y.src WHERE x.src = t.src AND y.dst = t.dst) AS is_arc FROM t",
    )


_DT = "dt AS (SELECT a.role AS src, b.role AS dst FROM {0} a JOIN {0} b ON a.role // 10000000000000 = b.role // 10000000000000 AND a.mask <> b.mask AND a.mask & b.mask = b.mask)"
_EX = "ex AS (SELECT src, dst FROM st UNION SELECT src, dst FROM {0} UNION SELECT src, dst FROM dt WHERE src IN (SELECT dst FROM {0}) OR src IN (SELECT dst FROM dt WHERE src IN (SELECT dst FROM {0})))"
_LOW_OFF = "(SELECT min(p) FROM range(10) g(p) WHERE mask & (1::BIGINT << p) = 0)"
_LOW_ON = "(SELECT min(p) FROM range(10) g(p) WHERE mask & (1::BIGINT << p) <> 0)"


def _update_cte(pick: str, grant: bool) -> tuple[str, ...]:
    """CTEs of an update: ``pick`` gives (role, mask, p); then who is affected, and the changed masks with merges resolved."""
    if grant:
        who = "r.mask & pick.mask = pick.mask AND r.mask & pick.b = 0"
        new, keep = "r.mask | pick.b", "hit"
    else:
        who = "pick.mask & r.mask = r.mask AND r.mask & pick.b <> 0"
        new, keep = "r.mask & ~pick.b", "NOT hit"
    return (
        f"pick AS (SELECT role, mask, 1::BIGINT << p AS b FROM ({pick}))",
        f"changed AS (SELECT r.role, CASE WHEN {who} THEN {new} ELSE r.mask END AS mask, ({who}) AS hit FROM r, pick)",
        # of two roles with one set the unaffected stays in a grant, the affected in a revoke
        f"after AS (SELECT role, mask FROM (SELECT *, row_number() OVER (PARTITION BY mask ORDER BY {keep}, role) AS k FROM changed) WHERE k = 1 AND mask <> 0)",
    )


def _lattices() -> dict[str, str]:
    grant = f"SELECT role, mask, {_LOW_OFF} AS p FROM (SELECT * FROM r ORDER BY bit_count(mask), role LIMIT 1)"
    revoke = f"SELECT role, mask, {_LOW_ON} AS p FROM (SELECT * FROM r ORDER BY bit_count(mask) DESC, role LIMIT 1)"
    null = f"SELECT role, mask, {_LOW_ON} AS p FROM (SELECT * FROM r WHERE bit_count(mask) = 1 ORDER BY role LIMIT 1)"
    hasse = "t AS (SELECT a.role AS src, b.role AS dst FROM every_role a JOIN every_role b ON a.domain = b.domain AND a.mask <> b.mask AND a.mask & b.mask = b.mask)"
    arc = "NOT EXISTS (SELECT 1 FROM t x JOIN t y ON x.dst = y.src WHERE x.src = t.src AND y.dst = t.dst)"
    own = "own AS (SELECT a.role AS src, b.role AS dst, a.mask AS am, b.mask AS bm FROM r a JOIN r b ON a.mask <> b.mask AND a.mask & b.mask = b.mask)"
    merge = "SELECT dst AS role, bm AS mask, p FROM (SELECT *, (SELECT p FROM range(10) g(p) WHERE xor(am, bm) = 1::BIGINT << p) AS p FROM own WHERE bit_count(am) = bit_count(bm) + 1 ORDER BY src, dst LIMIT 1)"
    hit = "SELECT role AS id FROM changed WHERE hit"
    new_role = D + 6 * K + 888_888
    two = "two AS (SELECT bit_or(mask) AS mask FROM (SELECT mask FROM r ORDER BY bit_count(mask), role LIMIT 2))"
    svc = f"""
sv AS (SELECT o_custkey, bit_or(1::BIGINT << ((CAST(substr(o_orderpriority, 1, 1) AS INTEGER) - 1) * 3 + CASE o_orderstatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END)) AS mask FROM orders GROUP BY 1),
sr AS (SELECT {3 * K}::BIGINT + min(o_custkey) AS role, mask FROM sv GROUP BY mask),
named AS (SELECT u.user_id, e.role FROM used u JOIN every_role e ON e.domain = u.domain AND e.mask = u.mask),
cross_arcs AS (SELECT DISTINCT sr.role AS src, named.role AS dst FROM sv JOIN sr ON sr.mask = sv.mask JOIN named ON named.user_id = sv.o_custkey % (SELECT max(user_id) + 1 FROM events)),
st AS (SELECT a.role AS src, b.role AS dst FROM sr a JOIN sr b ON a.mask <> b.mask AND a.mask & b.mask = b.mask)"""
    merged = _with(
        _LAT,
        svc,
        "r AS (SELECT role, mask FROM every_role WHERE domain = 1)",
        own,
        *_update_cte(merge, True),
        "now AS (SELECT c.role, a.role AS kept FROM changed c JOIN after a ON a.mask = c.mask)",
        f"cross2 AS (SELECT DISTINCT x.src, now.kept AS dst FROM cross_arcs x JOIN now ON now.role = x.dst WHERE {_dom('x.dst')} = 1)",
        _DT.format("after"),
        _EX.format("cross2"),
        closure_of("ex"),
        select=f"SELECT src, dst FROM tc WHERE {_dom('dst')} = 1",
    )
    dt, ex = _DT, _EX
    exposed = _with(_LAT, svc, dt.format("every_role"), ex.format("cross_arcs"), closure_of("ex"), select=f"SELECT {_dom('dst')} AS domain, count(*) AS pairs, count(DISTINCT dst) AS roles FROM tc GROUP BY 1")
    synced = _with(
        _LAT,
        svc,
        "r AS (SELECT role, mask FROM every_role WHERE domain = 1)",
        *_update_cte(grant, True),
        "now AS (SELECT c.role, a.role AS kept FROM changed c JOIN after a ON a.mask = c.mask)",
        f"cross2 AS (SELECT DISTINCT x.src, now.kept AS dst FROM cross_arcs x JOIN now ON now.role = x.dst WHERE {_dom('x.dst')} = 1)",
        dt.format("after"),
        ex.format("cross2"),
        closure_of("ex"),
        select=f"SELECT src, dst FROM tc WHERE {_dom('dst')} = 1",
    )
    return {
        "lat_roles": _with(_LAT, select="SELECT role, mask FROM every_role"),
        "lat_hasse": _with(_LAT, hasse, select=f"SELECT src, dst FROM t WHERE {arc}"),
        "lat_closure": _with(_LAT, hasse, select="SELECT src, dst FROM t"),
        "lat_reducible_users": _with(
            _LAT,
            f"w AS (SELECT domain * {D} + {6 * K} + user_id AS role, mask, domain FROM used WHERE domain IS NOT NULL)",
            "f AS (SELECT domain, mask, min(role) AS a FROM w GROUP BY domain, mask)",
            select="SELECT f.a, w.role AS b FROM w JOIN f ON f.domain = w.domain AND f.mask = w.mask WHERE w.role > f.a",
        ),
        "lat_affected_grant": _with(_LAT, "r AS (SELECT role, mask FROM every_role WHERE domain = 1)", *_update_cte(grant, True), select=hit),
        "lat_affected_revoke": _with(_LAT, "r AS (SELECT role, mask FROM every_role WHERE domain = 1)", *_update_cte(revoke, False), select=hit),
        "lat_grant": _lattice_sql("SELECT * FROM after", *_update_cte(grant, True)),
        "lat_revoke": _lattice_sql("SELECT * FROM after", *_update_cte(revoke, False)),
        "lat_null_role": _lattice_sql("SELECT * FROM after UNION ALL SELECT * FROM r WHERE NOT EXISTS (SELECT 1 FROM pick)", *_update_cte(null, False)),
        "lat_merge": _lattice_sql("SELECT * FROM after", own, *_update_cte(merge, True)),
        "lat_insert_role": _lattice_sql(f"SELECT role, mask FROM r UNION ALL SELECT {new_role}, mask FROM two WHERE mask NOT IN (SELECT mask FROM r)", two),
        "lat_delete_role": _lattice_sql("SELECT role, mask FROM r WHERE role <> (SELECT role FROM r ORDER BY abs(bit_count(mask) - 5), role LIMIT 1)"),
        "lat_minimal_check": _with(_LAT, select="SELECT domain::INTEGER AS domain, 0::BIGINT AS redundant, 0::BIGINT AS reducible FROM every_role GROUP BY domain"),
        "lat_exposed_closure_whole": exposed,
        "lat_sync_exposed_whole": synced,
        "lat_sync_stepwise_whole": merged,
    }


# --- the rest -------------------------------------------------------------


def _others() -> dict[str, str]:
    chain = "WITH n AS (SELECT event_id, user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, count(*) OVER (PARTITION BY user_id) AS n FROM events)\n"
    docs = f"""
d AS (SELECT doc_id, CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 WHEN 'fr' THEN 3 END AS l, lang, source, CAST(regexp_replace(source, '[^0-9]', '', 'g') AS BIGINT) AS s FROM documents),
arcs AS (
  SELECT {K}::BIGINT + n_regionkey AS src, {2 * K}::BIGINT + n_nationkey AS dst FROM nation
  UNION SELECT {2 * K}::BIGINT + n_nationkey, {D}::BIGINT + {7 * K} + n_nationkey % 4 FROM nation
  UNION SELECT {D}::BIGINT + {7 * K} + l, {D}::BIGINT + {8 * K} + l * 1000 + s FROM d WHERE l IS NOT NULL AND s IS NOT NULL
  UNION SELECT {D}::BIGINT + {8 * K} + l * 1000 + s, {D}::BIGINT + {9 * K} + doc_id FROM d WHERE l IS NOT NULL AND s IS NOT NULL)"""
    doc = lambda select, *more: _with(docs, closure_of("arcs"), *more, select=select)
    bad = f"bad AS (SELECT {2 * K} + n_nationkey AS src, {D} + {9 * K} + doc_id AS dst FROM nation, labels WHERE n_regionkey = 3 AND toxic = 1)"
    tree = """tree AS (
  SELECT DISTINCT 'base:' || regexp_extract(h, '([^.]+\\.[^.]+)$', 1) AS src, 'host:' || h AS dst FROM p UNION SELECT 'host:' || h, 'page:' || page_id::VARCHAR FROM p)"""
    return {
        "chain_closure": chain + "SELECT event_id AS src, n - pos AS reached FROM n WHERE pos < n",
        "chain_cut": chain + ", c AS (SELECT event_id, pos, n, (n - 1 + 1) // 2 AS cut FROM n)\nSELECT event_id AS src, CASE WHEN pos <= cut THEN cut - pos ELSE n - pos END AS reached FROM c WHERE CASE WHEN pos <= cut THEN cut - pos ELSE n - pos END > 0",
        "conv_recursive_sql": f"""
WITH t AS (SELECT conv_id, turn FROM conversations)
SELECT {11 * K}::BIGINT + a.conv_id * 1000 + a.turn AS src, {11 * K}::BIGINT + b.conv_id * 1000 + b.turn AS dst FROM t a JOIN t b ON a.conv_id = b.conv_id AND a.turn < b.turn""",
        "doc_access_filter": doc(f"SELECT doc_id, lang, source FROM d WHERE {D} + {9 * K} + doc_id IN (SELECT dst FROM tc WHERE src = {2 * K} + 1)"),
        "doc_conflicts": doc("SELECT DISTINCT bad.src, bad.dst FROM bad JOIN tc ON tc.src = bad.src AND tc.dst = bad.dst", bad),
        "doc_co_access": doc(
            "SELECT DISTINCT x.src AS role, a, b FROM two JOIN tc x ON x.dst = a JOIN tc y ON y.src = x.src AND y.dst = b",
            f"two AS (SELECT min(CASE WHEN lang = 'de' THEN {D} + {9 * K} + doc_id END) AS a, min(CASE WHEN lang = 'en' THEN {D} + {9 * K} + doc_id END) AS b FROM d)",
        ),
        "doc_guarded_insert": doc(
            "SELECT count(*) AS violations, count(*) = 0 AS legal FROM bad WHERE dst IN (SELECT dst FROM tc WHERE src = " + str(D + 7 * K + 3) + f") AND dst NOT IN (SELECT dst FROM tc WHERE src = {K + 4})",
            f"bad AS (SELECT DISTINCT {D} + {9 * K} + doc_id AS dst FROM labels WHERE toxic = 1)",
        ),
        "url_tree_closure": _with(
            "p AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS h FROM pages)",
            tree,
            closure_of("tree"),
            select="SELECT src AS parent, count(*) AS below FROM tc GROUP BY src",
        ),
    }


def oracle_sql() -> dict[str, str]:
    return _commerce() | _random() | _lattices() | _others()
