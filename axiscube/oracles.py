"""SQL for the registered queries, written for DuckDB over the raw tables: grids, range joins and recursive walks, never our kernels."""

from __future__ import annotations

from collections.abc import Sequence

NATION = "(SELECT n_nationkey, (row_number() OVER (ORDER BY n_regionkey, n_nationkey) - 1)::INT AS ord FROM nation)"

FACTS = {
    "c1": "SELECT n_regionkey AS c1, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS c2, CAST(round(o_totalprice * 100) AS BIGINT) AS v, o_orderkey, o_orderdate, o_orderstatus, n_name FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey",
    "c1m": "SELECT n_regionkey AS c1, (12 * (year(o_orderdate) - 1995) + month(o_orderdate) - 1)::INT AS c2, CAST(round(o_totalprice * 100) AS BIGINT) AS v FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey",
    "c2": f"SELECT (12 * (year(l_shipdate) - 1995) + month(l_shipdate) - 1)::INT AS c1, k.ord AS c2, (l_quantity - 1)::INT AS c3, (l_linestatus = 'O')::INT AS c4, CAST(round(l_extendedprice * 100) AS BIGINT) AS v, l_returnflag FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN {NATION} k ON s_nationkey = k.n_nationkey",
    "c3": "SELECT datediff('day', DATE '1995-01-01', l_shipdate::DATE)::INT AS c1, CAST(round(l_extendedprice * 100) AS BIGINT) AS v FROM lineitem",
    "c4": "SELECT (p_size - 1)::INT AS c1, (dense_rank() OVER (ORDER BY CAST(regexp_extract(p_brand, '([0-9]+)$', 1) AS INT)) - 1)::INT AS c2, (dense_rank() OVER (ORDER BY p_type) - 1)::INT AS c3, CAST(round(p_retailprice * 100) AS BIGINT) AS v FROM part",
    "c5": f"SELECT k.ord AS c1, (dense_rank() OVER (ORDER BY c_mktsegment) - 1)::INT AS c2, CAST(round(c_acctbal * 100) AS BIGINT) AS v FROM customer JOIN {NATION} k ON c_nationkey = k.n_nationkey",
    "c6": "SELECT (datediff('day', DATE '2024-01-01', ts::DATE) * 24 + hour(ts))::INT AS c1, (list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1)::INT AS c2, (user_id % 16)::INT AS c3, CAST(round(value * 100) AS BIGINT) AS v FROM events",
    "c7": "SELECT (dense_rank() OVER (ORDER BY lang) - 1)::INT AS c1, (dense_rank() OVER (ORDER BY source) - 1)::INT AS c2, least(length(bin(greatest(n_chars, 1))) - 1, 17)::INT AS c3, n_chars AS v FROM documents",
    "c8": "SELECT quality AS c1, toxic AS c2, k.ord AS c3, 1 AS v FROM labels JOIN documents USING (doc_id) JOIN (SELECT lang, (row_number() OVER (ORDER BY lang) - 1)::INT AS ord FROM (SELECT DISTINCT lang FROM documents)) k USING (lang)",
    "c9": "SELECT least(turn, 7)::INT AS c1, (dense_rank() OVER (ORDER BY role) - 1)::INT AS c2, length(text)::BIGINT AS v FROM conversations",
    "c10": "SELECT least(length(html) // 1000, 31)::INT AS c1, 1 AS v FROM pages",
    "c11": "SELECT label AS c1, (i - 1)::INT AS c2, CAST(round(embedding[i]::DOUBLE * 1000000) AS BIGINT) AS v FROM (SELECT label, embedding, unnest(range(1, 65)) AS i FROM embeddings)",
    "c12": "SELECT round(l_discount * 100)::INT AS c1, round(l_tax * 100)::INT AS c2, (l_quantity - 1)::INT AS c3, CAST(round(l_extendedprice * 100) AS BIGINT) AS v FROM lineitem",
}

SUMS = {"v_sum": "CAST(sum(v) AS BIGINT)", "v_cnt": "count(*)"}


# Where runs start on a day axis with blocks by the calendar: i the day, ms and ys the first days of its month and year, mend and yend the days after their last.
CALENDAR = {
    "anchored_month_first": "CASE WHEN i = ms THEN 0 ELSE ms + 1 END",
    "anchored_month_last": "CASE WHEN i = mend - 1 THEN 0 ELSE ms END",
    "local_month": "ms",
    "nested_calendar_first": "CASE WHEN i = ys THEN 0 WHEN i = greatest(ms, ys + 1) THEN ys + 1 ELSE greatest(ms, ys + 1) + 1 END",
    "nested_calendar_last": "CASE WHEN i = yend - 1 THEN 0 WHEN i = least(mend, yend - 1) - 1 THEN ys ELSE ms END",
}


def lo_sql(name: str, n: int, p: int = 0) -> str:
    """A query of (j, lo) of an encoding, from its definition."""
    if name == "nested":
        return (
            f"WITH RECURSIVE seg(s, l) AS (SELECT 0, {n} UNION ALL SELECT * FROM (SELECT CASE WHEN k = 0 THEN s + 1 ELSE s + (l + 1) // 2 + 1 END, "
            f"CASE WHEN k = 0 THEN (l + 1) // 2 - 1 ELSE l - (l + 1) // 2 - 1 END AS m FROM seg, (VALUES (0), (1)) t(k) WHERE l >= 2) WHERE m > 0) "
            f"SELECT s::INT AS j, s::INT AS lo FROM seg UNION ALL SELECT (s + (l + 1) // 2)::INT, s::INT FROM seg WHERE l >= 2"
        )
    if name in CALENDAR:
        return f"""SELECT i::INT AS j, ({CALENDAR[name]})::INT AS lo FROM (
  SELECT *, least(CAST(ms + day(last_day(dt)) AS BIGINT), {n}) AS mend, least(date_diff('day', DATE '1995-01-01', make_date(year(dt) + 1, 1, 1)), {n}) AS yend FROM (
  SELECT *, i - day(dt) + 1 AS ms, i - dayofyear(dt) + 1 AS ys FROM (SELECT i, (DATE '1995-01-01' + i::INT) AS dt FROM range({n}) t(i))))"""
    if name == "anchored":
        expr = f"CASE WHEN i % {p} = 0 THEN 0 ELSE i - i % {p} + 1 END"
    elif name == "local":
        q, r = divmod(n, p)
        cut = r * (q + 1)
        expr = f"CASE WHEN i < {cut} THEN i - i % {q + 1} ELSE i - (i - {cut}) % {max(1, q)} END"
    else:
        expr = {"raw": "i", "prefix": "0", "bit_tree": "i + 1 - ((i + 1) & -(i + 1))"}[name]
    return f"SELECT i::INT AS j, ({expr})::INT AS lo FROM range({n}) t(i)"


def grid_sql(shape: Sequence[int]) -> str:
    cols = ", ".join(f"g{i}.x::INT AS c{i + 1}" for i in range(len(shape)))
    strides = [1] * len(shape)
    for i in range(len(shape) - 2, -1, -1):
        strides[i] = strides[i + 1] * shape[i + 1]
    addr = " + ".join(f"g{i}.x * {s}" for i, s in enumerate(strides))
    return f"SELECT ({addr})::BIGINT AS addr, {cols} FROM " + ", ".join(f"range({n}) g{i}(x)" for i, n in enumerate(shape))


def base_sql(facts: str, d: int, sums: dict[str, str] = SUMS) -> str:
    keys = ", ".join(f"c{i + 1}" for i in range(d))
    return f"SELECT {keys}, {', '.join(f'{e} AS {n}' for n, e in sums.items())} FROM ({facts}) GROUP BY {keys}"


def cells_sql(facts: str, shape: Sequence[int], encs: Sequence[tuple], values: Sequence[str] = ("v_sum", "v_cnt"), base: str | None = None) -> str:
    """All cells of an encoded cube: axis after axis, each joined to the runs that its cells hold."""
    d = len(shape)
    keys = [f"c{i + 1}" for i in range(d)]
    parts, last = [f"s0 AS ({base or base_sql(facts, d)})"], "s0"
    for i, e in enumerate(encs):
        if e[0] == "raw":
            continue
        others = ", ".join([f"s.{k}" for k in keys if k != keys[i]])
        sums = ", ".join(f"CAST(sum(s.{v}) AS BIGINT) AS {v}" for v in values)
        group = f"{others}, l.j" if others else "l.j"
        parts.append(f"l{i} AS ({lo_sql(e[0], shape[i], *e[1:])})")
        parts.append(f"s{i + 1} AS (SELECT {others + ', ' if others else ''}l.j AS {keys[i]}, {sums} FROM {last} s JOIN l{i} l ON s.{keys[i]} BETWEEN l.lo AND l.j GROUP BY {group})")
        last = f"s{i + 1}"
    parts.append(f"g AS ({grid_sql(shape)})")
    out = ", ".join(f"coalesce({v}, 0)::BIGINT AS {v}" for v in values)
    return f"WITH {', '.join(parts)} SELECT addr, {', '.join(keys)}, {out} FROM g LEFT JOIN {last} USING ({', '.join(keys)})"


def direct_sql(facts: str, shape: Sequence[int], encs: Sequence[tuple], doubled: bool = False) -> str:
    """The same cells by the d-dimensional definition: one join on all axes."""
    keys = [f"c{i + 1}" for i in range(len(shape))]
    los = ", ".join(f"l{i} AS ({lo_sql(e[0], n, *e[1:])})" for i, (e, n) in enumerate(zip(encs, shape, strict=True)))
    joins = " ".join(f"JOIN l{i} ON g.{k} = l{i}.j" for i, k in enumerate(keys))
    on = " AND ".join(f"b.{k} BETWEEN l{i}.lo AND l{i}.j" for i, k in enumerate(keys))
    cols = ", ".join(f"g.{k}" for k in keys)
    v = "CAST(coalesce(sum(b.v_sum), 0) AS BIGINT)"
    out = f"{v} AS composed, {v} AS direct" if doubled else f"{v} AS v_sum, CAST(coalesce(sum(b.v_cnt), 0) AS BIGINT) AS v_cnt"
    return f"WITH b AS ({base_sql(facts, len(shape))}), g AS ({grid_sql(shape)}), {los} SELECT g.addr, {cols}, {out} FROM g {joins} LEFT JOIN b ON {on} GROUP BY g.addr, {cols}"


def queries_values(rows: Sequence[Sequence[int]], d: int) -> str:
    names = ", ".join(["qid", *[f"{e}{i + 1}" for i in range(d) for e in ("lo", "hi")]])
    return f"(VALUES {', '.join(str(tuple(r)) for r in rows)}) q({names})"


def batch_sql(facts: str, d: int, rows: Sequence[Sequence[int]], out: str | None = None) -> str:
    """Answers from the facts alone."""
    on = " AND ".join(f"f.c{i + 1} BETWEEN q.lo{i + 1} AND q.hi{i + 1}" for i in range(d))
    out = out or "CAST(coalesce(sum(f.v), 0) AS BIGINT) AS v_sum, count(f.v) AS v_cnt, CAST(sum(f.v) AS DOUBLE) / nullif(count(f.v), 0) AS v_avg"
    return f"SELECT q.qid, {out} FROM {queries_values(rows, d)} LEFT JOIN ({facts}) f ON {on} GROUP BY q.qid"


def box_sql(facts: str, box: Sequence[tuple[int, int]], out: str = "CAST(coalesce(sum(v), 0) AS BIGINT) AS v_sum, count(v) AS v_cnt, CAST(sum(v) AS DOUBLE) / nullif(count(v), 0) AS v_avg") -> str:
    where = " AND ".join(f"c{i + 1} BETWEEN {x} AND {y}" for i, (x, y) in enumerate(box))
    return f"SELECT {out} FROM ({facts}) WHERE {where}"


def walks_sql(encs: Sequence[tuple[str, int, int]]) -> str:
    """CTEs: runs (e, technique, n, param, j, lo) and walks (e, y, cells) of encodings (name, n, param)."""
    runs = " UNION ALL ".join(f"SELECT {i} AS e, '{name}' AS technique, {n} AS n, {p} AS param, j, lo FROM ({lo_sql(name, n, p)})" for i, (name, n, p) in enumerate(encs))
    return f"""runs AS MATERIALIZED ({runs}),
steps AS (WITH RECURSIVE w(e, y, cell) AS (SELECT e, j, j FROM runs UNION ALL SELECT w.e, w.y, r.lo - 1 FROM w JOIN runs r ON r.e = w.e AND r.j = w.cell WHERE r.lo > 0) SELECT * FROM w),
walks AS MATERIALIZED (SELECT e, y, list(cell) AS cells FROM steps GROUP BY e, y UNION ALL SELECT DISTINCT e, -1, []::INT[] FROM runs)"""


def costs_sql(encs: Sequence[tuple[str, int, int]]) -> str:
    """Exact costs by enumeration of ranges and updates."""
    return f"""WITH {walks_sql(encs)},
ranges AS (SELECT a.e, len(list_filter(a.cells, lambda c: NOT list_contains(b.cells, c))) + len(list_filter(b.cells, lambda c: NOT list_contains(a.cells, c))) AS reads
  FROM walks a JOIN walks b ON a.e = b.e AND b.y < a.y),
q AS (SELECT e, max(reads)::BIGINT AS worst_query, avg(reads) AS avg_query FROM ranges GROUP BY e),
touched AS (SELECT a.e, u.j AS u, count(*) AS k FROM runs a JOIN runs u ON a.e = u.e AND u.j BETWEEN a.lo AND a.j GROUP BY a.e, u.j),
t AS (SELECT e, max(k)::BIGINT AS worst_update, avg(k) AS avg_update FROM touched GROUP BY e)
SELECT technique, n, param, worst_query, avg_query, worst_update, avg_update FROM (SELECT DISTINCT e, technique, n, param FROM runs) JOIN q USING (e) JOIN t USING (e)"""


READS = "len(list_filter(a.cells, lambda c: NOT list_contains(b.cells, c))) + len(list_filter(b.cells, lambda c: NOT list_contains(a.cells, c)))"


def places_sql(cubes: Sequence[tuple[str, Sequence[str | None]]]) -> str:
    """(axis, c, facts) of facts and the names of their axes c1, c2, ...; None is an axis left out."""
    out = []
    for facts, names in cubes:
        known = " AND ".join(f"c{i + 1} IS NOT NULL" for i in range(len(names)))
        out += [f"SELECT '{a}' AS axis, c{i + 1} AS c, count(*) AS facts FROM ({facts}) WHERE {known} GROUP BY c{i + 1}" for i, a in enumerate(names) if a]
    return " UNION ALL ".join(out)


def met_sql(encs: Sequence[tuple[str, str, int, int]], places: str) -> str:
    """Costs of encodings (axis, name, n, param) by facts at places (axis, c, facts): each fact is an update of its cell, each two facts ask for the range between them."""
    named = ", ".join(f"({i}, '{a}')" for i, (a, *_) in enumerate(encs))
    return f"""WITH {walks_sql([e[1:] for e in encs])}, named(e, axis) AS (VALUES {named}),
held AS MATERIALIZED (SELECT e, c, facts FROM named JOIN ({places}) USING (axis)),
asked AS (SELECT a.e, {READS} AS reads, y.facts::HUGEINT * x.facts AS w FROM walks a JOIN held y ON y.e = a.e AND y.c = a.y JOIN walks b ON b.e = a.e AND b.y < a.y JOIN held x ON x.e = b.e AND x.c = b.y + 1),
q AS (SELECT e, max(reads)::BIGINT AS worst_query, sum(reads * w)::DOUBLE / sum(w)::DOUBLE AS avg_query FROM asked GROUP BY e),
touched AS (SELECT a.e, u.j AS u, count(*) AS k FROM runs a JOIN runs u ON a.e = u.e AND u.j BETWEEN a.lo AND a.j GROUP BY a.e, u.j),
t AS (SELECT e, max(k)::BIGINT AS worst_update, sum(k * facts::HUGEINT)::DOUBLE / sum(facts)::DOUBLE AS avg_update FROM touched JOIN held USING (e) WHERE c = u GROUP BY e)
SELECT axis, technique, n, param, worst_query, avg_query, worst_update, avg_update FROM (SELECT DISTINCT e, technique, n, param FROM runs) JOIN named USING (e) JOIN q USING (e) JOIN t USING (e)"""


def product_sql(choices: Sequence[tuple[str, Sequence[tuple[str, str, int, int]]]], facts: str, names: Sequence[str]) -> str:
    """(label columns, worst_query, avg_query, worst_update, avg_update) of choices of an encoding (axis, name, n, param) for each of the first axes of facts c1, c2, ...: products of the axes' costs, but for the average change, which is counted over the facts."""
    encs = list(dict.fromkeys(e for _, c in choices for e in c))
    known = " AND ".join(f"c{i + 1} IS NOT NULL" for i in range(len(names)))
    ups = ", ".join(f"ups{i} AS MATERIALIZED (SELECT x.i AS u, count(*) AS k FROM range({n}) x(i) JOIN ({lo_sql(name, n, p)}) l ON x.i BETWEEN l.lo AND l.j GROUP BY x.i)" for i, (_, name, n, p) in enumerate(encs))
    out = []
    for label, choice in choices:
        d, at = range(len(choice)), [encs.index(e) for e in choice]
        cost = {c: " * ".join(f"m{i}.{c}" for i in d) for c in ("worst_query", "avg_query", "worst_update")}
        joins = " ".join(f"JOIN ups{at[i]} k{i} ON k{i}.u = c{i + 1}" for i in d)
        mean = f"SELECT sum(facts::HUGEINT * {' * '.join(f'k{i}.k' for i in d)})::DOUBLE / sum(facts)::DOUBLE FROM cells {joins}"
        where = " AND ".join(f"m{i}.axis = '{e[0]}' AND m{i}.technique = '{e[1]}'" for i, e in enumerate(choice))
        out.append(f"SELECT {label}, ({cost['worst_query']})::BIGINT AS worst_query, {cost['avg_query']} AS avg_query, ({cost['worst_update']})::BIGINT AS worst_update, ({mean}) AS avg_update FROM {', '.join(f'm m{i}' for i in d)} WHERE {where}")
    return f"WITH m AS MATERIALIZED ({met_sql(encs, places_sql([(facts, names)]))}), cells AS MATERIALIZED (SELECT *, count(*) AS facts FROM (SELECT {', '.join(f'c{i + 1}' for i in range(len(names)))} FROM ({facts})) WHERE {known} GROUP BY ALL), {ups} {' UNION ALL '.join(out)}"


def workload_sql(encs: Sequence[tuple[str, int, int]], work: str, places: str) -> str:
    """(technique, workload, ranges, avg_cells, max_cells, worst_update, avg_update) of encodings of one axis over ranges (workload, x, y), by facts at places (c, facts) that ask for the ranges they lie in; a raw axis reads its range."""
    return f"""WITH {walks_sql([e for e in encs if e[0] != "raw"])}, held AS MATERIALIZED ({places}),
asked AS MATERIALIZED (SELECT workload, x, y, sum(facts)::HUGEINT AS w FROM ({work}) JOIN held ON c BETWEEN x AND y GROUP BY ALL),
reads AS (SELECT a.e, w.workload, w.w, {READS} AS reads FROM asked w JOIN walks a ON a.y = w.y JOIN walks b ON b.e = a.e AND b.y = w.x - 1),
q AS (SELECT e, workload, count(*)::BIGINT AS ranges, sum(reads * w)::DOUBLE / sum(w)::DOUBLE AS avg_cells, max(reads)::BIGINT AS max_cells FROM reads GROUP BY ALL),
touched AS (SELECT a.e, u.j AS u, count(*) AS k FROM runs a JOIN runs u ON a.e = u.e AND u.j BETWEEN a.lo AND a.j GROUP BY a.e, u.j),
t AS (SELECT e, max(k)::BIGINT AS worst_update, sum(k * facts::HUGEINT)::DOUBLE / sum(facts)::DOUBLE AS avg_update FROM touched JOIN held ON c = u GROUP BY e)
SELECT technique AS encoding, workload, ranges, avg_cells, max_cells, worst_update, avg_update FROM (SELECT DISTINCT e, technique FROM runs) JOIN q USING (e) JOIN t USING (e)
UNION ALL SELECT 'raw', workload, count(*)::BIGINT, sum((y - x + 1) * w)::DOUBLE / sum(w)::DOUBLE, max(y - x + 1)::BIGINT, 1::BIGINT, 1.0::DOUBLE FROM asked GROUP BY workload"""


def calendar_work_sql(n: int) -> str:
    """Spans of 1 to 12 whole months, and 30 days anywhere, on a day axis."""
    return f"""WITH m AS (SELECT i AS s, row_number() OVER (ORDER BY i) AS k, coalesce(lead(i) OVER (ORDER BY i), {n}) AS e FROM range({n}) t(i) WHERE day(DATE '1995-01-01' + i::INT) = 1)
SELECT 'months' AS workload, a.s AS x, b.e - 1 AS y FROM m a JOIN m b ON b.k BETWEEN a.k AND a.k + 11 UNION ALL SELECT 'thirty_days', i, i + 29 FROM range({n - 30}) t(i)"""


def sweep_sql(encs: Sequence[tuple[str, int, int]]) -> str:
    """costs_sql, with raw axes by their definition, as their walks are as long as the axis."""
    raw = sorted({n for e, n, _ in encs if e == "raw"})
    sizes = ", ".join(f"({n})" for n in raw)
    return f"""{costs_sql([e for e in encs if e[0] != "raw"])}
UNION ALL SELECT 'raw', n, 0, max(y.i - x.i + 1)::BIGINT, avg(y.i - x.i + 1), 1::BIGINT, 1.0::DOUBLE FROM (VALUES {sizes}) s(n) JOIN range({max(raw)}) x(i) ON x.i < n JOIN range({max(raw)}) y(i) ON y.i < n AND y.i >= x.i GROUP BY n"""


def complete_sql(encs: Sequence[tuple[str, int, int]], facts: str, days: int) -> str:
    """(technique, n, param, complete, parts, answers): whether the runs on the walks of both ends add up to each range of the parts of facts (c1, v), each part by itself."""
    sizes = ", ".join(f"({n})" for n in sorted({n for _, n, _ in encs}))
    return f"""WITH {walks_sql(encs)}, own AS MATERIALIZED (SELECT n, c1 * n // {days} AS k, sum(v)::BIGINT AS v FROM ({facts}), (VALUES {sizes}) s(n) GROUP BY ALL),
cells AS (SELECT e, y, unnest(cells) AS c FROM walks),
held AS (SELECT k.e, w.y, k.j AS k, count(r.j) AS times FROM runs k JOIN (SELECT DISTINCT e, y FROM walks) w ON w.e = k.e LEFT JOIN cells c ON c.e = k.e AND c.y = w.y LEFT JOIN runs r ON r.e = c.e AND r.j = c.c AND k.j BETWEEN r.lo AND r.j GROUP BY ALL),
checked AS (SELECT a.e, bool_and((a.times - b.times) * v = CASE WHEN a.k > b.y AND a.k <= a.y THEN v ELSE 0 END) AS complete, count(DISTINCT a.k) AS parts, sum((a.times - b.times) * v)::BIGINT AS answers
  FROM held a JOIN held b ON a.e = b.e AND a.k = b.k AND b.y < a.y JOIN (SELECT DISTINCT e, n FROM runs) z ON z.e = a.e JOIN own ON own.n = z.n AND own.k = a.k GROUP BY a.e)
SELECT technique, n, param, complete, parts, answers FROM (SELECT DISTINCT e, technique, n, param FROM runs) JOIN checked USING (e)"""


CHOICE = "CASE technique WHEN 'anchored' THEN 'anchored(' || n || ', ' || param || ', first)' WHEN 'nested' THEN 'nested(' || n || ', 2, first)' WHEN 'local' THEN 'local(' || n || ', ' || param || ')' ELSE technique || '(' || n || ')' END"


def tradeoff_sql(axes: Sequence[Sequence[tuple[str, int, int]]], average: bool, met: str | None = None, names: Sequence[str] = ()) -> str:
    """Every choice of one encoding an axis (axes of different lengths), its query and update cost, and whether no other is as good in one and better in the other. met: places (axis, c, facts) of axes of these names."""
    d = range(len(axes))
    q, u = ("avg_query", "avg_update") if average else ("worst_query", "worst_update")
    tables = ", ".join(f"(SELECT {CHOICE} AS choice{i + 1}, {q} AS q{i}, {u} AS u{i} FROM costs WHERE {f"axis = '{names[i]}'" if met else f'n = {axes[i][0][1]}'})" for i in d)
    cols = ", ".join(f"choice{i + 1}" for i in d)
    made = f"SELECT {cols}, {' * '.join(f'q{i}' for i in d)} AS query_cost, {' * '.join(f'u{i}' for i in d)} AS update_cost FROM {tables}"
    better = "SELECT 1 FROM front o WHERE o.query_cost <= t.query_cost AND o.update_cost <= t.update_cost AND (o.query_cost < t.query_cost OR o.update_cost < t.update_cost)"
    return f"WITH costs AS MATERIALIZED ({met_sql([(k, *e) for k, a in zip(names, axes, strict=True) for e in a], met) if met else costs_sql([e for a in axes for e in a])}), every AS MATERIALIZED ({made}), front AS MATERIALIZED (SELECT query_cost, min(update_cost) AS update_cost FROM every GROUP BY query_cost) SELECT *, NOT EXISTS ({better}) AS undominated FROM every t"


def box_grid_sql(shape: Sequence[int]) -> str:
    """All boxes (lo1, hi1, lo2, ...) of a small grid."""
    d = range(len(shape))
    cols = ", ".join(f"x{i}.i::INT AS lo{i + 1}, y{i}.i::INT AS hi{i + 1}" for i in d)
    return f"SELECT {cols} FROM " + ", ".join(f"range({n}) x{i}(i), range({n}) y{i}(i)" for i, n in enumerate(shape)) + " WHERE " + " AND ".join(f"x{i}.i <= y{i}.i" for i in d)


def address(parts: Sequence[str], shape: Sequence[int]) -> str:
    out = parts[0]
    for part, n in zip(parts[1:], shape[1:], strict=True):
        out = f"({out}) * {n} + ({part})"
    return f"({out})"


def band_ctes(shape: Sequence[int], bases: Sequence[Sequence[int]]) -> str:
    """Recursive CTEs of a band grid: g (addr, coordinates, parents), chain (addr, cell), boxes and reads (of each box), ups (of each source cell)."""
    d, h = range(len(shape)), len(bases[0])
    place = [[1] * (h + 1) for _ in d]
    for i in d:
        for k in range(1, h + 1):
            place[i][k] = place[i][k - 1] * bases[i][k - 1]
    level = "CASE " + " ".join(f"WHEN {' OR '.join(f'c{i + 1} % {place[i][k]} <> 0' for i in d)} THEN {k}" for k in range(1, h)) + f" ELSE {h} END" if h > 1 else "1"
    parents = [f"CASE lvl {' '.join(f'WHEN {k} THEN c{i + 1} - c{i + 1} % {place[i][k]}' for k in range(1, h))} END" if h > 1 else "NULL::INT" for i in d]
    up = address([f"p{i + 1}" for i in d], shape)
    corners = " UNION ALL ".join(
        f"SELECT bid, {address([f'(lo{i + 1} - 1)' if s >> i & 1 else f'hi{i + 1}' for i in d], shape)} AS corner, {(-1) ** bin(s).count('1')} AS sign FROM boxes" + (" WHERE " + " AND ".join(f"lo{i + 1} > 0" for i in d if s >> i & 1) if s else "") for s in range(1 << len(shape))
    )
    below, in_parent = " AND ".join(f"u.c{i + 1} <= c.c{i + 1}" for i in d), " AND ".join(f"u.c{i + 1} <= c.p{i + 1}" for i in d)
    return f"""g AS MATERIALIZED (SELECT *, {up} AS paddr FROM (SELECT *, {', '.join(f'({p})::INT AS p{i + 1}' for i, p in enumerate(parents))} FROM (SELECT *, {level} AS lvl FROM ({grid_sql(shape)})))),
chain AS (SELECT addr, addr AS cell FROM g UNION ALL SELECT k.addr, g.paddr FROM chain k JOIN g ON g.addr = k.cell WHERE g.paddr IS NOT NULL),
boxes AS MATERIALIZED (SELECT row_number() OVER () AS bid, * FROM ({box_grid_sql(shape)})),
netted AS (SELECT bid, cell FROM ({corners}) JOIN chain ON chain.addr = corner GROUP BY bid, cell HAVING sum(sign) <> 0),
reads AS (SELECT bid, count(*) AS reads FROM netted GROUP BY bid),
ups AS (SELECT u.addr, count(*) AS k FROM g u JOIN g c ON {below} WHERE c.paddr IS NULL OR NOT ({in_parent}) GROUP BY u.addr)"""
