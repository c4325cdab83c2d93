"""SQL of record views, steps, keyed noise and releases, for an engine that shares nothing with Spark."""

from __future__ import annotations

import math

#: The public list of event types.
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]

_ROW = {
    "basket_type": ("SELECT l_orderkey::VARCHAR AS rid, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey", "SELECT DISTINCT p_type AS item FROM part"),
    "basket_brand": ("SELECT l_orderkey::VARCHAR AS rid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey", "SELECT DISTINCT p_brand AS item FROM part"),
    "basket_name": ("SELECT l_orderkey::VARCHAR AS rid, p_name AS item FROM lineitem JOIN part ON l_partkey = p_partkey", "SELECT DISTINCT p_name AS item FROM part"),
    "basket_part": ("SELECT l_orderkey::VARCHAR AS rid, l_partkey::VARCHAR AS item FROM lineitem", "SELECT DISTINCT p_partkey::VARCHAR AS item FROM part"),
    "basket_supplier": ("SELECT l_orderkey::VARCHAR AS rid, l_suppkey::VARCHAR AS item FROM lineitem", "SELECT DISTINCT s_suppkey::VARCHAR AS item FROM supplier"),
    "customer_brand": ("SELECT o_custkey::VARCHAR AS rid, p_brand AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey", "SELECT DISTINCT p_brand AS item FROM part"),
    "customer_type": ("SELECT o_custkey::VARCHAR AS rid, p_type AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey", "SELECT DISTINCT p_type AS item FROM part"),
    "user_type": ("SELECT user_id::VARCHAR AS rid, event_type AS item FROM events", f"SELECT unnest({EVENT_TYPES!r}) AS item"),
    "userday_type": ("SELECT user_id::VARCHAR || ':' || strftime(ts, '%Y-%m-%d') AS rid, event_type AS item FROM events", f"SELECT unnest({EVENT_TYPES!r}) AS item"),
    "userday_bucket": (
        "SELECT user_id::VARCHAR || ':' || strftime(ts, '%Y-%m-%d') AS rid, event_type || ':' || (json_extract_string(props, '$.k')::INTEGER // 10)::VARCHAR AS item FROM events",
        f"SELECT event_type || ':' || k::VARCHAR AS item FROM (SELECT unnest({EVENT_TYPES!r}) AS event_type), range(10) t(k)",
    ),
    "doc_word": (
        "SELECT rid, (('0x' || substr(md5(w), 1, 8))::BIGINT % 1024)::VARCHAR AS item FROM (SELECT doc_id::VARCHAR AS rid, unnest(list_distinct(string_split(text, ' '))) AS w FROM documents) WHERE w <> ''",
        "SELECT k::VARCHAR AS item FROM range(1024) t(k)",
    ),
}


def records(view: str) -> str:
    """CTEs idx (item, idx) and rec (rid, items)."""
    pairs, universe = _ROW[view]
    order = "item::BIGINT" if view in ("basket_part", "basket_supplier", "doc_word") else "item"
    return f"""p AS ({pairs}), u AS ({universe}), idx AS (SELECT item, (row_number() OVER (ORDER BY {order}) - 1)::INTEGER AS idx FROM u),
rec AS (SELECT rid, list_sort(list(DISTINCT idx)) AS items FROM p JOIN idx ON p.item = idx.item WHERE p.item IS NOT NULL GROUP BY rid)"""


BUCKET = "(('0x' || substr(md5(rid), 1, 8))::BIGINT % 90)::INTEGER"


def step_of(updates: int) -> str:
    """Step of a record: 40 of 90 buckets are the initial load, the others are dealt over the updates."""
    if not updates:
        return "0"
    return f"CASE WHEN {BUCKET} < 40 THEN 0 ELSE 1 + ({BUCKET} - 40) % {updates} END"


def sets(view: str, updates: int, step: str | None = None) -> str:
    """Also CTE b (step, s, items, cnt); s is the itemset as text. ``step``: another rule of steps, of rid."""
    return f"""{records(view)},
b AS (SELECT {step or step_of(updates)} AS step, array_to_string(items, ',') AS s, items, count(*) AS cnt FROM rec GROUP BY 1, 2, 3)"""


def all_sets(view: str) -> str:
    """Also CTE t (s, items, cnt) of all records, whatever their step."""
    return f"""{records(view)},
t AS (SELECT array_to_string(items, ',') AS s, items, count(*) AS cnt FROM rec GROUP BY 1, 2)"""


def uniform(key: str) -> str:
    return f"((('0x' || substr(md5({key}), 1, 13))::BIGINT)::DOUBLE + 0.5) / {float(1 << 52)!r}"


def laplace(key: str, scale: str) -> str:
    u = f"({uniform(key)})"
    return f"(-({scale}) * sign({u} - 0.5) * ln(1 - 2 * abs({u} - 0.5)))"


def paths(n: int, fan_out: int) -> str:
    """CTEs c (s, items), px (s, j, id, parent, leaf, eps) and nd (its nodes) of all itemsets of a taxonomy of one or two levels."""
    every = f"""c AS (SELECT array_to_string(items, ',') AS s, items FROM (SELECT (SELECT list(i::INTEGER ORDER BY i) FROM range({n}) r(i)
    WHERE (k >> i) & 1 = 1) AS items FROM range(1, {2**n}) t(k)))"""
    if n <= fan_out:
        return f"""{every},
px AS (SELECT s, 0 AS j, md5(s) AS id, 'root' AS parent, true AS leaf, 1.0::DOUBLE AS eps FROM c),
nd AS (SELECT DISTINCT id, parent, j, leaf, eps FROM px)"""
    groups = -(-n // fan_out)
    rest = 0.5 * (1 - 1 / (groups + 1))
    code = 1 << 40
    return f"""{every},
up AS (SELECT s, items, list_sort(list_distinct(list_transform(items, lambda x: x // {fan_out}))) AS g FROM c),
pp AS (SELECT s, g, j, md5(array_to_string(list_concat(list_filter(items, lambda x: list_position(g, x // {fan_out}) <= j)::BIGINT[],
    list_transform(g[j + 1:], lambda x: x + {code})::BIGINT[]), ',')) AS id FROM (SELECT s, items, g, unnest(range(0, len(g) + 1)) AS j FROM up)),
px AS (SELECT s, j::INTEGER AS j, id, coalesce(lag(id) OVER (PARTITION BY s ORDER BY j), 'root') AS parent, j = len(g) AS leaf,
    CASE WHEN j = 0 THEN {0.5 / (groups + 1)!r} WHEN j = len(g) THEN 0.5 + {rest!r} / len(g) ELSE {rest!r} / len(g) END::DOUBLE AS eps FROM pp),
nd AS (SELECT DISTINCT id, parent, j, leaf, eps FROM px)"""


def tree_series(view: str, n: int, fan_out: int, budgets: list[float], c1: float = 2.0, c2: float = 2.0, mode: str = "strict", visit: str = "known", carry: bool = True, retain: bool = False, reuse: bool = False, scheme: str = "mean", secret: str = "dpset", each: str | None = None, step: str | None = None) -> str:
    """CTEs x0..x<last> (state of each node after a step) and rel (step, s, noisy, copies) of a series on a taxonomy of up to two levels.

    Node by node, one step after the other: counts from the sets that come in and the sets that wait, noise, thresholds, then
    from the root down which nodes are reached, and where each itemset's records stop. ``each``: no series but a release of each
    step by itself, of its ``batch`` alone or of ``all`` records up to it.
    """
    deepest = 0 if n <= fan_out else -(-n // fan_out)
    out = [sets(view, len(budgets) - 1, step), paths(n, fan_out)]
    carry = carry and each is None
    if each == "all":
        out.append(f"upto AS (SELECT k::INTEGER AS step, s, sum(cnt)::BIGINT AS cnt FROM b, range({len(budgets)}) r(k) WHERE b.step <= k GROUP BY 1, 2)")
    source = "upto" if each == "all" else "b"
    out.append("x_ AS (SELECT id, false AS known, false AS est, 0.0::DOUBLE AS psum, 0 AS visits, 0.0::DOUBLE AS sia, 0.0::DOUBLE AS theta, 0.0::DOUBLE AS nc, NULL::DOUBLE AS alpha, false AS counted, false AS phantom, -1 AS began FROM nd)")
    out.append("w_ AS (SELECT s, 0::BIGINT AS w, 0 AS d FROM c)")
    before = "_"
    for i, share in enumerate(budgets):
        alpha = f"CASE WHEN NOT leaf AND est THEN NULL WHEN leaf AND parent_est THEN {share!r} ELSE eps * {share!r} END" if reuse else f"eps * {share!r}"
        of = f"CASE WHEN leaf THEN {math.sqrt(2.0) * c2!r} ELSE {math.sqrt(2.0) * c1!r} END"
        mean = f"{of} * sia2 / greatest(visits2, 1)" if scheme == "mean" else f"{of} / alpha"
        noise = laplace(f"'{secret}|{i}|' || id", "1 / alpha")
        touched = "(n > 0 OR known)" if visit == "known" else "n > 0"
        if mode == "strict":
            stays = "CASE WHEN leaf THEN known OR nc >= theta2 ELSE est2 END"
        else:
            stays = "leaf OR est2 OR psum2 > 0" if retain else "leaf OR est2"
        out.append(f"""e{i} AS (SELECT px.id, sum(coalesce(b.cnt, 0) + CASE WHEN px.j >= w.d THEN w.w ELSE 0 END) AS n
    FROM px JOIN w{before} w ON w.s = px.s LEFT JOIN {source} b ON b.s = px.s AND b.step = {i} GROUP BY px.id),
a{i} AS (SELECT *, {touched} AS hit, {mean} AS theta2 FROM (SELECT *, psum + nc AS psum2, visits + (alpha IS NOT NULL)::INTEGER AS visits2, sia + coalesce(1 / alpha, 0) AS sia2
    FROM (SELECT *, CASE WHEN alpha IS NULL THEN 0 ELSE n + {noise} END AS nc FROM (SELECT *, {alpha} AS alpha
    FROM (SELECT nd.*, e.n, x.known, x.est, x.psum, x.visits, x.sia, x.theta, x.began, x.phantom, x.alpha AS old_alpha, x.nc AS old_nc, coalesce(p.est, false) AS parent_est
    FROM nd JOIN e{i} e ON e.id = nd.id JOIN x{before} x ON x.id = nd.id LEFT JOIN x{before} p ON p.id = nd.parent))))),
f{i} AS (SELECT *, NOT leaf AND CASE WHEN hit THEN est OR psum2 >= theta2 WHEN known THEN est ELSE nc >= theta2 END AS est2 FROM a{i})""")
        levels = []
        for j in range(deepest + 1):
            reached = "true AS reached" if j == 0 else "f.known OR (p.est2 AND p.reached) AS reached"
            join = "" if j == 0 else f" JOIN l{i}_{j - 1} p ON p.id = f.parent"
            out.append(f"l{i}_{j} AS (SELECT f.*, {reached} FROM f{i} f{join} WHERE f.j = {j})")
            levels.append(f"SELECT * FROM l{i}_{j}")
        out.append(f"""k{i} AS (SELECT *, CASE WHEN NOT reached THEN false WHEN hit THEN {stays} WHEN known THEN true ELSE nc >= theta2 END AS kept FROM ({' UNION ALL '.join(levels)})),
x{i} AS (SELECT id, kept AS known, kept AND est2 AS est, CASE WHEN NOT kept THEN 0 WHEN hit THEN psum2 WHEN known THEN psum ELSE nc END AS psum,
    CASE WHEN NOT kept THEN 0 WHEN hit THEN visits2 WHEN known THEN visits ELSE 1 END AS visits, CASE WHEN NOT kept THEN 0 WHEN hit THEN sia2 WHEN known THEN sia ELSE 1 / alpha END AS sia,
    CASE WHEN hit OR NOT known THEN theta2 ELSE theta END AS theta, CASE WHEN hit OR NOT known THEN nc ELSE old_nc END AS nc, CASE WHEN hit OR NOT known THEN alpha ELSE old_alpha END AS alpha,
    kept AND (hit OR NOT known) AS counted, kept AND (phantom OR NOT (hit OR known)) AS phantom, CASE WHEN NOT kept THEN -1 WHEN known THEN began ELSE {i} END AS began FROM k{i})""")
        out.append(_waits(i, before, mode, carry, retain))
        before = "_" if each else str(i)
    rel = " UNION ALL ".join(
        f"SELECT {i} AS step, px.s, psum AS noisy, round(psum)::BIGINT AS copies FROM x{i} x JOIN px ON px.id = x.id AND px.leaf WHERE known AND psum >= theta AND round(psum) >= 1" for i in range(len(budgets))
    )
    out.append(f"rel AS ({rel})")
    return ",\n".join(out)


def _waits(i: int, before: str, mode: str, carry: bool, retain: bool) -> str:
    """CTE w<i> (s, w, d): how many records of an itemset wait, and the place on its path from which they are counted again."""
    if not carry or not (mode == "strict" or retain):
        return f"w{i} AS (SELECT s, 0::BIGINT AS w, 0 AS d FROM c)"
    stop = f"""q{i} AS (SELECT px.s, min(px.j) FILTER (NOT k.est2) AS j FROM px JOIN k{i} k ON k.id = px.id GROUP BY px.s),
z{i} AS (SELECT q.s, q.j, k.*, coalesce(b.cnt, 0) AS news, w.w, w.d FROM q{i} q JOIN px ON px.s = q.s AND px.j = q.j JOIN (SELECT id, leaf, known, nc, theta2, psum2 FROM k{i}) k ON k.id = px.id
    JOIN w{before} w ON w.s = q.s LEFT JOIN b ON b.s = q.s AND b.step = {i})"""
    if mode == "strict":
        return f"{stop},\nw{i} AS (SELECT s, CASE WHEN leaf AND (known OR nc >= theta2) THEN 0 ELSE news + w END AS w, j AS d FROM z{i})"
    # What waits goes on if its node has ripened; else it stays, beside the new records that stop at the same pending node.
    return f"""{stop},
r{i} AS (SELECT z.*, z.d > 0 AND p.est2 AS ripe FROM z{i} z LEFT JOIN px ON px.s = z.s AND px.j = z.d - 1 LEFT JOIN k{i} p ON p.id = px.id),
w{i} AS (SELECT s, CASE WHEN ripe OR d = 0 THEN 0 ELSE w END + CASE WHEN NOT leaf AND psum2 > 0 THEN news + CASE WHEN ripe THEN w ELSE 0 END ELSE 0 END AS w,
    CASE WHEN NOT leaf AND psum2 > 0 THEN j + 1 WHEN ripe THEN 0 ELSE d END AS d FROM r{i})"""


def workload(n: int, longest: int, n_items: int, seed: str = "workload") -> str:
    """CTE q (qid, items)."""
    u = uniform(f"'{seed}|' || qid || '|' || i")
    return f"q AS (SELECT qid::INTEGER AS qid, list_sort(list(DISTINCT floor({u} * {n_items})::INTEGER)) AS items FROM range({n}) a(qid), range(1, {longest + 1}) z(i) WHERE i <= qid % {longest} + 1 GROUP BY qid)"
