"""SQL that says the same as the registered queries, in another way: exhaustive ranking, recursive closure, unrolled rounds."""

from __future__ import annotations

import re

from joinery.plans.index import ROUNDS

SET, SESSIONS, K = 20, 50, 10


def _parent(key: str, depth: int) -> str:
    c, i = f"({key} // {SET})", f"({key} % {SET})"
    b = f"(1 + (7 * {c} + 3) % {depth})"
    return f"CASE WHEN {i} = 0 OR {b} = 1 THEN NULL WHEN {i} < {b} THEN {key} - 1 ELSE {SET} * {c} + (5 * {i} + 3 * {c}) % ({b} - 1) END"


def tables(depth: int = 5, complexity: int = 5, width: int = 1, n: str = "(SELECT count(*) FROM part)", sessions: int = SESSIONS, weights=(1 / 3, 1 / 3, 1 / 3), universal: bool | str = True, selection: str = "sel_anchored", base: str = "base_uniform", rounds: int = ROUNDS, axis: str = "minmax", isa: bool = True) -> dict[str, str]:
    """Named common table expressions; each may use those before it.

    universal: whether there is an artificial connector; "pinned" if it counts among users and gives nothing.
    """
    a, b, g = (repr(float(w)) for w in weights)
    wanted = "2" if complexity == 2 else f"2 + connector_id % {complexity - 1}"
    t = {
        "comp": f"SELECT p_partkey AS component_id, p_name AS name, p_partkey // {SET} AS category, p_size, {_parent('p_partkey', depth)} AS parent_id FROM part WHERE p_partkey < {n}",
        "up": "SELECT component_id AS special_id, component_id AS general_id, 0 AS hops FROM comp UNION ALL SELECT u.special_id, c.parent_id, u.hops + 1 FROM up u JOIN comp c ON c.component_id = u.general_id WHERE c.parent_id IS NOT NULL",
        "lev": "SELECT special_id AS component_id, max(hops) + 1 AS level FROM up GROUP BY 1",
        "own": "SELECT component_id, CASE WHEN j % 2 = 0 THEN 'in' ELSE 'out' END AS direction, CASE WHEN j % 4 = 3 THEN 'x' || component_id WHEN j % 2 = 0 THEN 'rin' ELSE 'rout' END AS relation, 'a' || component_id || '_' || j AS attribute FROM (SELECT component_id, unnest(range(0, (CASE WHEN parent_id IS NULL THEN 2 ELSE 1 END) + p_size % 4)) AS j FROM comp)",
        "items": "SELECT u.special_id AS component_id, direction, relation, attribute FROM up u JOIN own o ON o.component_id = u.general_id",
        "sz": "SELECT component_id, count(*) AS size FROM items GROUP BY 1",
        "clo": "SELECT special_id, general_id, hops, 1 - g.size / s.size AS penalty FROM up JOIN sz s ON s.component_id = special_id JOIN sz g ON g.component_id = general_id",
        "par": "SELECT component_id AS child_id, parent_id FROM comp WHERE parent_id IS NOT NULL",
        "basket": f"SELECT DISTINCT l_orderkey // {width} AS connector_id, l_partkey AS component_id FROM lineitem WHERE l_partkey < {n}",
        "ranked": f"SELECT *, row_number() OVER (PARTITION BY connector_id ORDER BY (31 * component_id + 17 * connector_id) % 1009, component_id) AS position, {wanted} AS wanted FROM basket",
        "con": f"SELECT connector_id, max(wanted) AS n_members, row_number() OVER (ORDER BY connector_id) - 1 AS ordinal FROM ranked GROUP BY connector_id HAVING max(position) >= max(wanted) ORDER BY connector_id LIMIT floor(3.5 * (SELECT count(*) FROM comp))::BIGINT",
        "mem": "SELECT r.connector_id, component_id, position FROM ranked r JOIN con c ON c.connector_id = r.connector_id WHERE position <= n_members",
        "cclo": "SELECT s, g FROM (SELECT x.connector_id AS s, y.connector_id AS g, count(DISTINCT y.component_id) AS n FROM mem x JOIN clo c ON c.special_id = x.component_id JOIN mem y ON y.component_id = c.general_id GROUP BY 1, 2) JOIN con ON con.connector_id = g WHERE n = n_members",
        "cstrict": "SELECT s, g FROM cclo p WHERE s <> g AND NOT EXISTS (SELECT 1 FROM cclo q WHERE q.s = p.g AND q.g = p.s) AND NOT EXISTS (SELECT 1 FROM cclo q JOIN cclo w ON w.s = q.g AND w.g = q.s WHERE q.s = p.s AND q.g < q.s) AND NOT EXISTS (SELECT 1 FROM cclo q JOIN cclo w ON w.s = q.g AND w.g = q.s WHERE q.s = p.g AND q.g < q.s)",
        "cpar": "SELECT s AS child_id, g AS parent_id FROM cstrict p WHERE NOT EXISTS (SELECT 1 FROM cstrict x JOIN cstrict y ON x.g = y.s WHERE x.s = p.s AND y.g = p.g)",
        "node": "SELECT 'component' AS kind, component_id AS id FROM comp UNION ALL SELECT 'connector', connector_id FROM con",
        "base_uniform": "SELECT kind, id, 1.0::DOUBLE / count(*) OVER (PARTITION BY kind) AS base FROM node",
        "zipf": "SELECT 'component' AS kind, component_id AS id, 1.0::DOUBLE / (component_id + 1) AS v FROM comp UNION ALL SELECT 'connector', connector_id, 1.0::DOUBLE / (ordinal + 1) FROM con",
        "base_zipf": "SELECT kind, id, v / sum(v) OVER (PARTITION BY kind) AS base FROM zipf",
        "used": "SELECT c.component_id, coalesce(sum(l_quantity), 0) AS v FROM comp c LEFT JOIN lineitem l ON l_partkey = c.component_id GROUP BY 1",
        "usage": "SELECT 'component' AS kind, component_id AS id, v FROM used UNION ALL SELECT 'connector', connector_id, avg(v) FROM mem JOIN used USING (component_id) GROUP BY connector_id",
        "base_usage": "SELECT kind, id, v / sum(v) OVER (PARTITION BY kind) AS base FROM usage",
        "rated": f"SELECT c.connector_id, coalesce(sum(o_totalprice), 0) AS v FROM con c LEFT JOIN orders o ON o.o_orderkey // {width} = c.connector_id GROUP BY 1",
        "rating": "SELECT 'connector' AS kind, connector_id AS id, v FROM rated UNION ALL SELECT 'component', c.component_id, coalesce(avg(v), 0) FROM comp c LEFT JOIN mem m ON m.component_id = c.component_id LEFT JOIN rated r ON r.connector_id = m.connector_id GROUP BY c.component_id",
        "base_rating": "SELECT kind, id, v / sum(v) OVER (PARTITION BY kind) AS base FROM rating",
        "users": f"SELECT component_id, count(*) + {int(bool(universal))} AS n_users FROM mem GROUP BY 1",
        "edge": "SELECT kind, source, target, 1.0::DOUBLE / count(*) OVER (PARTITION BY kind, source) AS share FROM (SELECT 'component' AS kind, parent_id AS source, child_id AS target FROM par " + ("UNION ALL SELECT 'connector', parent_id, child_id FROM cpar " if isa else "") + "UNION ALL SELECT kind, id, id FROM node)",
        "imp_0": f"SELECT kind, id, base AS imp FROM {base}" + (" UNION ALL SELECT 'universal', -1, 0.0" if universal is True else ""),
    }
    for k in range(rounds):
        old = f"imp_{k}"
        artificial = f"UNION ALL SELECT 'component', component_id, {a} * (SELECT imp FROM {old} WHERE kind = 'universal') / (SELECT count(*) FROM comp) FROM comp UNION ALL SELECT 'universal', -1, {a} * sum(imp / coalesce(n_users, 1)) FROM {old} LEFT JOIN users ON component_id = id WHERE kind = 'component' UNION ALL SELECT 'universal', -1, {b} * imp FROM {old} WHERE kind = 'universal'" if universal is True else ""
        t[f"imp_{k + 1}"] = f"""SELECT kind, id, sum(m) AS imp FROM (
            SELECT 'component' AS kind, component_id AS id, {a} * imp / n_members AS m FROM mem JOIN con USING (connector_id) JOIN {old} ON kind = 'connector' AND id = connector_id
            UNION ALL SELECT 'connector', connector_id, {a} * imp / n_users FROM mem JOIN users USING (component_id) JOIN {old} ON kind = 'component' AND id = component_id
            UNION ALL SELECT e.kind, target, {b} * imp * share FROM edge e JOIN {old} o ON o.kind = e.kind AND o.id = e.source
            UNION ALL SELECT kind, id, {g} * base FROM {base} {artificial}) GROUP BY 1, 2"""
    last = f"imp_{rounds}"
    t["ends"] = f"SELECT max(imp) AS hi, min(imp) AS lo FROM {last} WHERE kind = 'connector'"
    p0 = "round(1 - imp, 9)" if axis == "one_minus" else "round(CASE WHEN round(hi - lo, 15) > 0 THEN (hi - imp) / (hi - lo) ELSE 0 END, 9)"
    t |= {
        "ilist": f"SELECT connector_id, p0, row_number() OVER (ORDER BY p0, connector_id) AS rank0 FROM (SELECT id AS connector_id, {p0} AS p0 FROM {last}, ends WHERE kind = 'connector')",
        "defs": "SELECT connector_id, p0, rank0, list_sort(list(component_id)) AS members FROM mem JOIN ilist USING (connector_id) GROUP BY 1, 2, 3",
        "met": "SELECT c.special_id AS component_id, m.connector_id, c.penalty, m.component_id AS stand_in, row_number() OVER (PARTITION BY c.special_id, m.connector_id ORDER BY c.penalty, c.special_id <> c.general_id, m.component_id) AS nth FROM mem m JOIN clo c ON c.general_id = m.component_id",
        "plist": "SELECT component_id, connector_id, penalty, stand_in, row_number() OVER (PARTITION BY component_id ORDER BY penalty, connector_id) AS rank FROM met WHERE nth = 1",
        "plen": "SELECT component_id, count(*) AS length FROM plist GROUP BY 1",
        "heir": "SELECT general_id AS component_id, arg_min(special_id, (100 - level)::BIGINT * 1000000000 + special_id) AS heir FROM up JOIN lev ON lev.component_id = special_id GROUP BY 1",
        "truth": f"SELECT s AS session_id, connector_id FROM range(0, {sessions}) AS r(s) JOIN con ON ordinal = (131 * s) % (SELECT count(*) FROM con)",
        "sel_anchored": "SELECT DISTINCT t.session_id, h.heir AS component_id FROM truth t JOIN con USING (connector_id) JOIN mem m USING (connector_id) JOIN heir h ON h.component_id = m.component_id WHERE n_members <= 2 OR position < n_members",
        "sel_two": "SELECT DISTINCT t.session_id, h.heir AS component_id FROM truth t JOIN mem m USING (connector_id) JOIN heir h ON h.component_id = m.component_id WHERE position <= 2",
        "sel_n2": f"SELECT DISTINCT s AS session_id, (7919 * s + 104729 * j) % (SELECT count(*) FROM comp) AS component_id FROM range(0, {sessions}) AS r(s), range(0, 2) AS q(j)",
        "sel_n5": f"SELECT DISTINCT s AS session_id, (7919 * s + 104729 * j) % (SELECT count(*) FROM comp) AS component_id FROM range(0, {sessions}) AS r(s), range(0, 5) AS q(j)",
        "sel_n10": f"SELECT DISTINCT s AS session_id, (7919 * s + 104729 * j) % (SELECT count(*) FROM comp) AS component_id FROM range(0, {sessions}) AS r(s), range(0, 10) AS q(j)",
        "sel": f"SELECT * FROM {selection}",
        "nsel": "SELECT session_id, count(*) AS n FROM sel GROUP BY 1",
        "pt": "SELECT session_id, connector_id, d.p0, d.rank0, round(s2, 9) AS sum_sq_penalty, s1, mx, n - k AS n_unlinked, len(list_filter(members, lambda x: NOT list_contains(used, x))) AS n_foreign, best_rank FROM (SELECT session_id, connector_id, sum(penalty * penalty) AS s2, sum(penalty) AS s1, max(penalty) AS mx, count(*) AS k, list(stand_in) AS used, min(rank) AS best_rank FROM sel JOIN plist USING (component_id) GROUP BY 1, 2) JOIN nsel USING (session_id) JOIN defs d USING (connector_id)",
        "scored": "SELECT *, round(sqrt(p0 * p0 + sum_sq_penalty + n_unlinked + n_foreign), 9) AS distance FROM pt",
        "top_all": "SELECT *, row_number() OVER (PARTITION BY session_id ORDER BY distance, connector_id) AS rank FROM scored",
        "cut": "SELECT session_id, rank AS r, round(i.p0 * i.p0 + s + n - c, 9) AS cutoff2 FROM (SELECT session_id, rank, sum(penalty * penalty) AS s, count(*) AS c FROM sel JOIN plist USING (component_id) GROUP BY 1, 2) JOIN nsel USING (session_id) JOIN ilist i ON i.rank0 = rank",
        "caps": "SELECT session_id, max(r) AS cap FROM cut GROUP BY 1",
        "ready": "SELECT session_id, connector_id, greatest(least(best_rank, rank0), coalesce((SELECT min(r) FROM cut c WHERE c.session_id = s.session_id AND round(cutoff2, 8) > round(distance * distance, 8)), 1000000000)) AS ready FROM scored s",
        "ready_rank": "SELECT session_id, ready, row_number() OVER (PARTITION BY session_id ORDER BY ready, connector_id) AS n FROM ready",
    }
    for k in (3, 10):
        t[f"halt_{k}"] = f"SELECT c.session_id, least(cap, coalesce(ready, cap)) AS halt_round, cap FROM caps c LEFT JOIN ready_rank r ON r.session_id = c.session_id AND n = {k}"
    t["dep"] = "SELECT session_id, component_id AS list_id, least(halt_round, coalesce(length, 0)) AS depth FROM sel LEFT JOIN plen USING (component_id) JOIN halt_10 USING (session_id) UNION ALL SELECT session_id, -1, least(halt_round, (SELECT count(*) FROM ilist)) FROM halt_10"
    t["costs"] = "SELECT session_id, sum(depth) AS cost, count(*) AS n_lists, max(depth) AS max_depth FROM dep GROUP BY 1"
    t["wire"] = "SELECT connector_id, position AS seq, component_id AS src, lead(component_id) OVER (PARTITION BY connector_id ORDER BY position) AS dst FROM mem"
    t["ends_of"] = "SELECT component_id, min(attribute) FILTER (direction = 'out') AS src_attr, min(attribute) FILTER (direction = 'in') AS dst_attr FROM items GROUP BY 1"
    return t


def renamed(suffix: str, **options) -> dict[str, str]:
    """Importance and what follows from it under other options, with a suffix to each name."""
    every = tables(**options)
    own = [n for n in every if re.fullmatch(r"imp_\d+|ends|ilist|defs|pt|scored|top_all", n)]
    word = re.compile(r"\b(" + "|".join(own) + r")\b")
    return {f"{n}_{suffix}": word.sub(lambda m: f"{m.group(1)}_{suffix}", every[n]) for n in own}


def sql(final: str, extra: dict[str, str] | None = None, **options) -> str:
    """The final SELECT with the expressions that it needs, in their order."""
    every = tables(**options) | (extra or {})
    order: list[str] = []

    def visit(text: str, above: tuple[str, ...] = ()) -> None:
        for name in sorted(set(re.findall(r"\b[a-z_]+[a-z_0-9]*\b", text)) & every.keys()):
            if name not in order and name not in above:
                visit(every[name], (*above, name))
                order.append(name)

    visit(final)
    if not order:
        return final
    # the one recursive expression cannot be materialised
    return "WITH RECURSIVE " + ",\n".join(f"{n} AS {'' if n == 'up' else 'MATERIALIZED '}({every[n]})" for n in order) + "\n" + final
