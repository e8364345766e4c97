"""DuckDB SQL for the mining queries: the updated database is always mined from scratch, by joins, so every maintainer is held
against an answer that shares nothing with it."""

from __future__ import annotations

FACTS = {
    "order_facets": """SELECT l_orderkey AS tid, unnest(['T:' || p_type, 'W:' || p_name, 'S:' || p_size]) AS item
        FROM lineitem JOIN part ON l_partkey = p_partkey""",
    "order_brands": "SELECT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "order_parts": "SELECT l_orderkey AS tid, printf('P%09d', l_partkey) AS item FROM lineitem",
    "customer_brands": """SELECT o_custkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey
        JOIN orders ON l_orderkey = o_orderkey""",
    "user_day_events": """SELECT user_id * 100000 + date_diff('day', DATE '1970-01-01', ts::DATE) AS tid,
        unnest(['E:' || event_type, 'K:' || CAST(floor(CAST(json_extract_string(props, '$.k') AS INT) / 10) AS INT)]) AS item FROM events""",
    "document_terms": "SELECT doc_id AS tid, unnest(regexp_extract_all(lower(text), '[a-z]{3,}')) AS item FROM documents",
}
TIDS = {
    "order_facets": "SELECT o_orderkey AS tid FROM orders",
    "order_brands": "SELECT o_orderkey AS tid FROM orders",
    "order_parts": "SELECT o_orderkey AS tid FROM orders",
    "document_terms": "SELECT doc_id AS tid FROM documents",
}


def in_updated(j: int, k: int) -> str:
    """Of a residue split, what the updated database holds."""
    return f"tid % {100 + k} >= {j}"


def in_old(j: int, k: int) -> str:
    return f"tid % {100 + k} < 100"


def mined(view: str, num: int, den: int, depth: int, where: str = "true", name: str = "m", facts: str | None = None, tids: str | None = None) -> str:
    """CTEs that end in {name}_all(k, itemset, sup): all large sets of up to depth items of the baskets for which ``where`` holds."""
    m = name
    facts = facts or FACTS[view]
    tids = tids or TIDS.get(view) or f"SELECT DISTINCT tid FROM ({facts})"
    out = [
        f"{m}_f AS (SELECT DISTINCT tid, item FROM ({facts}) WHERE item IS NOT NULL AND {where})",
        f"{m}_n AS (SELECT count(*) AS n FROM ({tids}) WHERE {where})",
        f"{m}_1 AS (SELECT item AS i1, CAST(count(*) AS BIGINT) AS sup FROM {m}_f GROUP BY item HAVING count(*) * {den} >= (SELECT n FROM {m}_n) * {num})",
        f"{m}_g AS (SELECT tid, item FROM {m}_f WHERE item IN (SELECT i1 FROM {m}_1))",
        f"{m}_o1 AS (SELECT tid, item AS i1 FROM {m}_g)",
    ]
    for k in range(2, depth + 1):
        cols = ", ".join(f"i{x}" for x in range(1, k))
        out.append(f"{m}_j{k} AS (SELECT o.*, g.item AS i{k} FROM {m}_o{k - 1} o JOIN {m}_g g ON o.tid = g.tid AND g.item > o.i{k - 1})")
        out.append(f"{m}_{k} AS (SELECT {cols}, i{k}, CAST(count(*) AS BIGINT) AS sup FROM {m}_j{k} GROUP BY ALL HAVING count(*) * {den} >= (SELECT n FROM {m}_n) * {num})")
        if k < depth:
            on = " AND ".join(f"j.i{x} = l.i{x}" for x in range(1, k + 1))
            out.append(f"{m}_o{k} AS (SELECT j.* FROM {m}_j{k} j JOIN {m}_{k} l ON {on})")
    union = " UNION ALL ".join(f"SELECT CAST({k} AS INT) AS k, {' || chr(124) || '.join(f'i{x}' for x in range(1, k + 1))} AS itemset, sup FROM {m}_{k}" for k in range(1, depth + 1))
    out.append(f"{m}_all AS ({union})")
    return ",\n".join(out)


def itemsets(view: str, num: int, den: int, depth: int, where: str = "true", **more) -> str:
    return f"WITH {mined(view, num, den, depth, where, **more)}\nSELECT k, itemset, sup FROM m_all"


def totals(view: str, num: int, den: int, depth: int, points: dict[str, str], label: str, kind: str = "INT", extra: str = "") -> str:
    """One row for each point: its label, the number of large sets and the sum of their counts."""
    ctes = [mined(view, num, den, depth, where, name=f"m{i}") for i, where in enumerate(points.values())]
    rows = " UNION ALL ".join(f"SELECT CAST({p} AS {kind}) AS {label}, count(*)::BIGINT AS n_itemsets, sum(sup)::BIGINT AS total_sup{extra} FROM m{i}_all" for i, p in enumerate(points))
    return f"WITH {', '.join(ctes)}\n{rows}"


def rules(name: str, num: int, den: int, out: str) -> str:
    """CTE out(body, head, sup, sup_body, confidence) of rules from {name}_all, any split of a set."""
    return f"""{out}_p AS (SELECT string_split(itemset, '|') AS items, sup FROM {name}_all WHERE k > 1),
{out}_m AS (SELECT items, sup, unnest(range(1, (1 << len(items)) - 1)) AS mask FROM {out}_p),
{out}_s AS (SELECT sup, array_to_string([items[x] FOR x IN range(1, len(items) + 1) IF (mask >> (x - 1)) & 1 = 1], '|') AS body,
    array_to_string([items[x] FOR x IN range(1, len(items) + 1) IF (mask >> (x - 1)) & 1 = 0], '|') AS head FROM {out}_m),
{out} AS (SELECT s.body, s.head, s.sup, b.sup AS sup_body, round(s.sup / b.sup, 6) AS confidence FROM {out}_s s
    JOIN {name}_all b ON s.body = b.itemset WHERE s.sup * {den} >= b.sup * {num})"""


def candidates(view: str, num: int, den: int, depth: int, j: int, k: int, reserve: bool, buckets: int = 4096, name: str = "c", facts: str | None = None, tids: str | None = None) -> str:
    """CTEs that end in {name}_all(k, part, gone, hit): every candidate of every level of an update by a residue split, its part,
    the prune that removes it and whether the hash table lets it pass. All counts are taken from the baskets: in the
    deleted, the unchanged and the inserted part. {name}_n has the parts' sizes."""
    c, m = name, 100 + k
    facts = facts or FACTS[view]
    tids = tids or TIDS.get(view) or f"SELECT DISTINCT tid FROM ({facts})"
    flags = f"(tid % {m} < {j})::INT AS mi, (tid % {m} >= {j} AND tid % {m} < 100)::INT AS ke, (tid % {m} >= 100)::INT AS pl"
    out = [
        f"{c}_n AS (SELECT sum(mi) AS n_minus, sum(ke) AS n_kept, sum(pl) AS n_plus, sum(mi + ke) AS n_old, sum(ke + pl) AS n_new, sum(pl) - sum(mi) AS g FROM (SELECT {flags} FROM ({tids})))",
        f"{c}_f AS (SELECT DISTINCT tid, item FROM ({facts}) WHERE item IS NOT NULL)",
        f"{c}_i AS (SELECT item, row_number() OVER (ORDER BY item) - 1 AS code FROM (SELECT DISTINCT item FROM {c}_f))",
        f"{c}_e AS (SELECT tid, code, {flags} FROM {c}_f JOIN {c}_i USING (item))",
        f"{c}_b AS (SELECT (a.code * 92821 + b.code * 68917) % {buckets} AS bucket FROM {c}_e a JOIN {c}_e b ON a.tid = b.tid AND a.code < b.code WHERE a.mi = 0 GROUP BY 1 HAVING count(*) * {den} >= (SELECT n_new FROM {c}_n) * {num})",
        f"{c}_c1 AS (SELECT code AS i1, n_plus AS bp, n_minus AS bm, true AS hit FROM {c}_i, {c}_n)",
        f"{c}_o1 AS (SELECT tid, code AS i1, mi, ke, pl FROM {c}_e)",
        f"{c}_j1 AS (SELECT * FROM {c}_o1)",
    ]
    for x in range(1, depth + 1):
        cols = [f"i{y}" for y in range(1, x + 1)]
        if x > 1:
            last, head = x - 1, " AND ".join(f"a.i{y} = b.i{y}" for y in range(1, x - 1)) or "true"
            # The two joined sets lack the last item and the one before; each other subset lacks one of the first.
            rest = [[y for y in range(1, x + 1) if y != gone] for gone in range(1, x - 1)]
            at = lambda y: f"b.i{last}" if y == x else f"a.i{y}"
            joins = "".join(f" JOIN {c}_l{last} s{q} ON " + " AND ".join(f"s{q}.i{p + 1} = {at(y)}" for p, y in enumerate(ys)) for q, ys in enumerate(rest))
            names = ["a", "b", *(f"s{q}" for q in range(len(rest)))]
            least = lambda col: f"least({', '.join(f'{n}.{col}' for n in names)})"
            hit = f"((a.i1 * 92821 + b.i1 * 68917) % {buckets}) IN (SELECT bucket FROM {c}_b)" if x == 2 else "true"
            out.append(f"{c}_c{x} AS (SELECT {', '.join(f'a.i{y}' for y in range(1, x))}, b.i{last} AS i{x}, {least('dp')} AS bp, {least('d')} AS bm, {hit} AS hit FROM {c}_l{last} a JOIN {c}_l{last} b ON {head} AND a.i{last} < b.i{last}{joins})")
            out.append(f"{c}_j{x} AS (SELECT o.*, e.code AS i{x} FROM {c}_o{last} o JOIN {c}_e e ON o.tid = e.tid AND e.code > o.i{last})")
        on = " AND ".join(f"c.{y} = x.{y}" for y in cols)
        moved = "n_minus > n_plus AND NOT p AND NOT early_small AND (bp - bm) * {den} >= g * {num}".format(den=den, num=num) if reserve else "false"
        out.append(f"{c}_x{x} AS (SELECT {', '.join(cols)}, sum(mi) AS mi, sum(ke) AS ke, sum(pl) AS pl FROM {c}_j{x} GROUP BY ALL)")
        out.append(
            f"{c}_s{x} AS (SELECT *, {moved} AS r FROM (SELECT *, (dm + ke) * {den} >= n_old * {num} AS p, bp * {den} <= g * {num} AS early_small FROM "
            f"(SELECT {', '.join('c.' + y for y in cols)}, bp, bm, hit, coalesce(x.mi, 0) AS dm, coalesce(x.ke, 0) AS ke, coalesce(x.pl, 0) AS dp FROM {c}_c{x} c LEFT JOIN {c}_x{x} x ON {on}), {c}_n))"
        )
        out.append(
            f"{c}_g{x} AS (SELECT *, CASE WHEN p THEN 'P' WHEN r THEN 'R' ELSE 'Q' END AS part, CASE WHEN p AND (dm + ke + bp) * {den} < n_new * {num} THEN 'bound_large' WHEN NOT p AND early_small THEN 'bound_small' "
            f"WHEN p AND (ke + bp) * {den} < n_new * {num} THEN 'minus_large' WHEN NOT p AND NOT r AND (bp - dm) * {den} <= g * {num} THEN 'minus_small' "
            f"WHEN NOT p AND NOT r AND (dp - dm) * {den} <= g * {num} THEN 'change' WHEN r AND dp * {den} <= g * {num} THEN 'reserved' END AS gone FROM {c}_s{x})"
        )
        if x < depth:
            out.append(f"{c}_l{x} AS (SELECT {', '.join(cols)}, dp, CASE WHEN r THEN bm ELSE dm END AS d FROM {c}_g{x} WHERE gone IS NULL AND (ke + dp) * {den} >= n_new * {num})")
            if x > 1:
                out.append(f"{c}_o{x} AS (SELECT j.* FROM {c}_j{x} j JOIN {c}_l{x} l ON {' AND '.join(f'j.{y} = l.{y}' for y in cols)})")
            else:
                out[-1] += f", {c}_p1 AS (SELECT o.* FROM {c}_o1 o JOIN {c}_l1 l USING (i1))"
    union = " UNION ALL ".join(f"SELECT {x} AS k, part, gone, hit FROM {c}_g{x}" for x in range(1, depth + 1))
    out.append(f"{c}_all AS ({union})")
    return ",\n".join(out).replace(f"FROM {c}_o1 o JOIN {c}_e e", f"FROM {c}_p1 o JOIN {c}_e e")


def costs(name: str, out: str) -> str:
    """CTE out(method, k, part, n_cands, n_rows) of the four methods, from the candidates of {name}."""
    looked = {
        "deleted": ("n_minus", "part IN ('P', 'Q') AND (gone IS NULL OR gone NOT LIKE 'bound%')"),
        "inserted": ("n_plus", "gone IS NULL OR gone NOT LIKE 'bound%' AND gone NOT LIKE 'minus%'"),
        "unchanged": ("n_kept", "part IN ('Q', 'R') AND gone IS NULL"),
        "updated": ("n_new", "true"),
    }
    rows = []
    for method, hashed, parts in (("level-wise", False, ("updated",)), ("hashed level-wise", True, ("updated",)), ("maintainer", False, ("deleted", "inserted", "unchanged")), ("hashed maintainer", True, ("deleted", "inserted", "unchanged"))):
        where = " WHERE hit" if hashed else ""
        for part in parts:
            size, test = looked[part]
            rows.append(f"SELECT '{method}' AS method, k, '{part}' AS part, CAST(count(*) FILTER ({test}) AS BIGINT) AS n_cands, CAST((SELECT {size} FROM {name}_n) AS BIGINT) AS n_rows FROM {name}_all{where} GROUP BY k")
    return f"{out} AS ({' UNION ALL '.join(rows)})"
