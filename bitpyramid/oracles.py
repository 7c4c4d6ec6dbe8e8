"""DuckDB SQL with the same rows as the registered queries."""

from __future__ import annotations

from bitpyramid.functions.grid import POINT_SETS
from bitpyramid.plans.workload import generator_sql


def _interleave(x: str, y: str, h: int) -> str:
    return " + ".join(f"((({x}) >> {i}) & 1) * {1 << (2 * i + 1)} + ((({y}) >> {i}) & 1) * {1 << (2 * i)}" for i in range(h)) or "0"


def pts(name: str, h: int, *columns: str) -> str:
    """CTE ``pts``: cells and Z keys of a point set, with columns of its table."""
    s = POINT_SETS[name]
    g = s.grid(h)
    more = "".join(f", {c}" for c in (*s.key, *columns))
    return f"raw as (select {g.cell_sql(g.x, 'duckdb')} as px, {g.cell_sql(g.y, 'duckdb')} as py{more} from {s.table} where cast({g.x.duckdb or g.x.spark} as double) is not null and cast({g.y.duckdb or g.y.spark} as double) is not null), pts as (select *, cast({_interleave('px', 'py', h)} as bigint) as z from raw)"


def w(h: int, n: int, frac: float) -> str:
    return f"w as ({generator_sql(n, frac, h, 'duckdb')})"


def occupancy(name: str, h: int) -> str:
    return f"with {pts(name, h)}, c as (select z, count(*) as n from pts group by z) select count(*) as cells, cast(sum(n) as bigint) as points, min(n) as least, max(n) as most from c"


def box_counts(name: str, h: int) -> str:
    return f"with {pts(name, h)} " + " union all ".join(f"select cast({k} as int) as level, count(distinct z >> {2 * (h - k)}) as boxes from pts" for k in range(h + 1))


def range_count(name: str, h: int, n: int, frac: float) -> str:
    return f"with {pts(name, h)}, c as (select px, py, count(*) as n from pts group by px, py), {w(h, n, frac)} select qid, cast(coalesce(sum(n), 0) as bigint) as cnt from w left join c on px between x0 and x1 and py between y0 and y1 group by qid"


def range_rows(name: str, key: str, h: int, n: int, frac: float) -> str:
    return f"with {pts(name, h)}, {w(h, n, frac)} select qid, {key} as pid from w join pts on px between x0 and x1 and py between y0 and y1"


RANGE_REFINE_ORDERS = """
with q as (select cast(range as bigint) as qid, range * 97 % 2000 as lo_x, range * 97 % 2000 + 150 as hi_x, cast(range * 20011 % 400000 as double) as lo_y, cast(range * 20011 % 400000 as double) + 60000.5 as hi_y from range(1, 21)),
o as (select o_orderkey, date_diff('day', date '1995-01-01', cast(o_orderdate as date)) as x, o_totalprice as y from orders)
select qid, o_orderkey as pid from q join o on x between lo_x and hi_x and y between lo_y and hi_y
"""


def z_keys(name: str, key: str, h: int) -> str:
    return f"with {pts(name, h)} select {key}, px, py, z from pts"


def _hilbert(source: str, key: str, h: int) -> str:
    """CTEs up to ``s0``: ``key`` and the Hilbert key ``d`` of the cells x, y of ``source``, a step a bit."""
    sql, last = f"s{h} as (select {key}, x, y, cast(0 as bigint) as d from {source})", f"s{h}"
    for b in range(h - 1, -1, -1):
        s = 1 << b
        rx, ry = f"((x >> {b}) & 1)", f"((y >> {b}) & 1)"
        mx, my = f"(x & {s - 1})", f"(y & {s - 1})"
        sql += f", s{b} as (select {key}, case when {ry} = 1 then {mx} when {rx} = 1 then {s - 1} - {my} else {my} end as x, case when {ry} = 1 then {my} when {rx} = 1 then {s - 1} - {mx} else {mx} end as y, d + {s * s} * xor(3 * {rx}, {ry}) as d from {last})"
        last = f"s{b}"
    return sql


def hilbert_keys(name: str, key: str, h: int) -> str:
    return f"with {pts(name, h)}, cell as (select {key}, px as x, py as y from pts), {_hilbert('cell', key, h)} select {key}, cast(d as bigint) as hk from s0"


def hilbert_ranges(h: int, n: int, frac: float) -> str:
    """Runs of the keys of all cells of each query."""
    return f"""with {w(h, n, frac)}, a as (select qid, y0, y1, unnest(range(x0, x1 + 1)) as x from w), cell as (select qid, x, unnest(range(y0, y1 + 1)) as y from a), {_hilbert('cell', 'qid', h)},
g as (select qid, d, d - row_number() over (partition by qid order by d) as k from s0) select qid, cast(min(d) as bigint) as lo, cast(max(d) as bigint) as hi from g group by qid, k"""


def _label(z: str, level: int, h: int) -> str:
    return f"rpad(lpad(bin({z} >> {2 * (h - level)}), {2 * level}, '0'), {2 * h}, '*')"


def node_labels(name: str, h: int, level: int) -> str:
    return f"with {pts(name, h)} select {_label('z', level, h)} as label, count(*) as n from pts group by 1"


def string_labels(name: str, h: int) -> str:
    return f"with {pts(name, h)} select {_label('z', h, h)} as label, count(*) as n from pts where {_label('z', h, h)} like '0010%' group by 1"


def z_ranges(h: int, n: int, frac: float) -> str:
    return f"""with {w(h, n, frac)}, a as (select qid, y0, y1, unnest(range(x0, x1 + 1)) as x from w), b as (select qid, x, unnest(range(y0, y1 + 1)) as y from a),
c as (select qid, cast({_interleave('x', 'y', h)} as bigint) as z from b), g as (select qid, z, z - row_number() over (partition by qid order by z) as k from c)
select qid, min(z) as lo, max(z) as hi from g group by qid, k"""


def _levels(h: int, of: str, source: str, low: int = 0) -> str:
    return " union all ".join(f"select cast({k} as int) as level, {of.format(shift=2 * (h - k))} from {source}" for k in range(low, h + 1))


def node_cards(name: str, h: int) -> str:
    return f"with {pts(name, h)}, u as ({_levels(h, 'z >> {shift} as prefix', 'pts')}) select level, prefix, count(*) as card from u group by 1, 2"


def node_bits(name: str, key: str, h: int, level: int) -> str:
    return f"with {pts(name, h)}, o as (select z, row_number() over (order by {key}) - 1 as pos from pts) select z >> {2 * (h - level)} as prefix, pos from o"


def sized(name: str, h: int, order: str = "arrival") -> str:
    """CTEs up to ``nodes``: level, prefix, size (bytes by the closed rule), card."""
    key = ", ".join(POINT_SETS[name].key)
    by = key if order == "arrival" else f"z, {key}"
    return f"""{pts(name, h)}, o as (select z, row_number() over (order by {by}) - 1 as pos from pts), u as ({_levels(h, 'z >> {shift} as prefix, pos', 'o')}),
wd as (select level, prefix, pos >> 6 as wn, count(*) as bits from u group by 1, 2, 3),
pv as (select *, coalesce(lag(wn) over (partition by level, prefix order by wn), -1) as pw, lag(bits) over (partition by level, prefix order by wn) as pb from wd),
nodes as (select level, prefix, cast(8 * sum((bits < 64)::int + (wn > pw + 1)::int + (bits = 64 and not (coalesce(pb, 0) = 64 and wn = pw + 1))::int + (wn = 0 and bits < 64)::int) as bigint) as size, sum(bits) as card from pv group by 1, 2)"""


def bitmap_sizes(name: str, h: int, order: str = "arrival") -> str:
    return f"with {sized(name, h, order)} select level, count(*) as nodes, cast(sum(size) as bigint) as bytes from nodes group by level"


def _touched(h: int, top: int) -> str:
    return " union all ".join(f"select qid, cast({k} as int) as level, n.prefix, n.size from w join nx n on n.level = {k} and n.nx between (x0 >> {h - k}) and (x1 >> {h - k}) and n.ny between (y0 >> {h - k}) and (y1 >> {h - k})" for k in range(top + 1))


def _planned(name: str, h: int, n: int, frac: float) -> str:
    """CTEs up to ``pairs``: qid, level, prefix, icost, ecost."""
    deinter = lambda bit: " + ".join(f"((prefix >> {2 * i + bit}) & 1) * {1 << i}" for i in range(h))
    return f"""with {sized(name, h)}, {w(h, n, frac)}, nx as (select *, {deinter(1)} as nx, {deinter(0)} as ny from nodes),
t as ({_touched(h, h)}), lv as (select prefix as leaf, size from nodes where level = {h}),
sums as (select level, prefix, sum(size) as leaf_sum from ({_levels(h, 'leaf >> {shift} as prefix, size', 'lv')}) group by 1, 2),
hit as (select qid, prefix as leaf, size from t where level = {h}), ic as (select qid, level, prefix, sum(size) as icost from ({_levels(h, 'leaf >> {shift} as prefix, qid, size', 'hit')}) group by 1, 2, 3),
pairs as (select t.qid, t.level, t.prefix, cast(coalesce(icost, 0) as bigint) as icost, cast(t.size + leaf_sum - coalesce(icost, 0) as bigint) as ecost from t join sums using (level, prefix) left join ic using (qid, level, prefix) where t.level < {h})"""


def relevant_nodes(name: str, h: int, n: int, frac: float) -> str:
    return _planned(name, h, n, frac) + " select qid, level, prefix from pairs"


def node_costs(name: str, h: int, n: int, frac: float) -> str:
    return _planned(name, h, n, frac) + " select *, ecost < icost as exclusive from pairs"


def cut_no_io(name: str, h: int, n: int, frac: float) -> str:
    sql = _planned(name, h, n, frac) + f", cn as (select level, prefix, cast(sum(least(icost, ecost)) as bigint) as cost, bool_or(ecost < icost) as reads from pairs group by 1, 2), r{h - 1} as (select level, prefix, cost, reads, cost as r, true as own from cn where level = {h - 1})"
    for k in range(h - 2, -1, -1):
        sql += f", r{k} as (select c.level, c.prefix, cost, reads, least(cost, stay) as r, cost <= stay as own from cn c join (select prefix >> 2 as prefix, sum(r) as stay from r{k + 1} group by 1) s using (prefix) where c.level = {k})"
    sql += ", o0 as (select * from r0)"
    for k in range(1, h):
        sql += f", o{k} as (select r.* from r{k} r join o{k - 1} p on r.prefix >> 2 = p.prefix where not p.own)"
    parts = " union all ".join(f"select level, prefix, reads, cost from o{k} where own" for k in range(h))
    return sql + f" select level, prefix, case when reads then 'E' else 'I' end as kind, cost from ({parts})"


def _packed(h: int, target: int, split: int | None) -> str:
    """CTE ``f`` after ``nodes``: a fold over each level (or each subtree at level ``split``) in Z order: the open block's fill, and the next free number."""
    part = "0" if split is None else f"prefix >> (2 * greatest(0, level - {split}))"
    return f"""s as (select level, prefix, size, {part} as part, row_number() over (partition by level, {part} order by prefix) as i from nodes),
f as (select level, part, prefix, size, i, 0 as block_id, case when size >= {target} then -1 else 0 end as opened, case when size >= {target} then 0 else size end as filled, cast(1 as bigint) as free from s where i = 1
union all select s.level, s.part, s.prefix, s.size, s.i,
 case when s.size >= {target} then f.free when f.opened >= 0 and f.filled < {target} then f.opened else f.free end,
 case when s.size >= {target} then (case when f.filled < {target} then f.opened else -1 end) when f.opened >= 0 and f.filled < {target} then f.opened else f.free end,
 case when s.size >= {target} then (case when f.filled < {target} then f.filled else 0 end) when f.opened >= 0 and f.filled < {target} then f.filled + s.size else s.size end,
 case when s.size >= {target} then f.free + 1 when f.opened >= 0 and f.filled < {target} then f.free else f.free + 1 end
 from f join s on s.level = f.level and s.part = f.part and s.i = f.i + 1)"""


def block_packing(name: str, h: int, target: int) -> str:
    return f"with recursive {sized(name, h)}, {_packed(h, target, None)} select level, prefix, cast(block_id as bigint) as block_id from f"


def cost_models_leaf_only(name: str, h: int, n: int, frac: float, target: int, split: int) -> str:
    return _planned(name, h, n, frac).replace("with ", "with recursive ", 1) + f""", {_packed(h, target, split)}, met as (select qid, f.prefix, f.size, part, block_id from hit join f on f.level = {h} and f.prefix = leaf),
whole as (select part, block_id, sum(size) as bytes from f where level = {h} group by 1, 2), used as (select distinct part, block_id from met), own as (select distinct prefix, size from met)
select (select count(*) from met) as operations, (select count(*) from used) as io_blocks, (select cast(coalesce(sum(bytes), 0) as bigint) from used join whole using (part, block_id)) as io_bytes,
 (select cast(coalesce(sum(size), 0) as bigint) from met) as cpu_bytes, (select cast(coalesce(sum(size), 0) as bigint) from own) as mem_bytes"""


def working_set_at(name: str, h: int, n: int, frac: float, target: int, split: int, level: int) -> str:
    """Distinct blocks of operating leaves under each node of one level that some query reads leaves of."""
    return _planned(name, h, n, frac).replace("with ", "with recursive ", 1) + f""", {_packed(h, target, split)}, own as (select qid, prefix as node, ecost < icost as e from pairs where level = {level}),
under as (select prefix as leaf, prefix >> {2 * (h - level)} as node, part, block_id from f where level = {h}),
acc as (select own.node, part, block_id from own join under on under.node = own.node left join hit on hit.qid = own.qid and hit.leaf = under.leaf where (hit.leaf is null) = e),
per as (select node, count(distinct (part, block_id)) as k from acc group by 1) select min(k) as least, max(k) as most, cast(sum(k) as bigint) as total, count(*) as nodes from per"""


def digits(name: str, h: int, n: int, by: str, columns: str | None = None) -> str:
    own = ", ".join(f"(z >> {2 * (h - i - 1)}) & 3 as d{i + 1}" for i in range(n))
    return f"with {pts(name, h)}, d as (select {own} from pts) select {columns or ', '.join(f'd{i + 1}' for i in range(n))}, count(*) as n from d group by {by}"


def cells_sql(name: str, h: int) -> str:
    return f"with {pts(name, h)}, c as (select z, count(*) as n from pts group by z)"


def cells_window(name: str, h: int, column: str) -> str:
    return cells_sql(name, h) + f" select z, n, {column.replace('dense_rank()', 'dense_rank()')} from c".replace("dense_rank() over (partition by z >> 4 order by n desc) as rk", "cast(dense_rank() over (partition by z >> 4 order by n desc) as int) as rk")


def labelled(h: int, level: int, negate: str) -> str:
    return f"with {pts('docs', h)} select z >> {2 * (h - level)} as node, count(*) as n from pts where {negate} exists (select 1 from labels l where l.doc_id = pts.doc_id) group by 1"


def join_nation(h: int, n: int, frac: float) -> str:
    return f"with {pts('orders', h, 'o_custkey')}, {w(h, n, frac)} select qid, n_name, count(*) as n from w join pts on px between x0 and x1 and py between y0 and y1 join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey group by 1, 2"


def set_query(how: str, h: int) -> str:
    side = lambda i: f"select event_id from w join pts on px between x0 and x1 and py between y0 and y1 where qid = {i}"
    return f"with {pts('events', h)}, {w(h, 2, 0.25)} {side(1)} {how} {side(2)}"


def late_drop(h: int, level: int, cut: str) -> str:
    """Counts per day and node of what is not late: batches split at ``cut``; later rows older than a day before the first batch's end go."""
    return f"""with {pts('events', h, 'ts')}, b as (select *, event_id % 2 as late from pts), m as (select max(ts) as top from b where late = 0),
k as (select * from b, m where late = 0 or cast(date_trunc('day', ts) as timestamp) + interval 1 day > top - {cut}) select cast(ts as date) as day, z >> {2 * (h - level)} as node, count(*) as n from k group by 1, 2"""


def nearest(h: int, k: int) -> str:
    """The k orders nearest to each of some cells, by squared cell distance, then key."""
    return f"""with {pts('orders', h)}, q as (select cast(range as bigint) as qid, range * 37 % {1 << h} as qx, range * 53 % {1 << h} as qy from range(1, 11)),
d as (select qid, o_orderkey, (px - qx) * (px - qx) + (py - qy) * (py - qy) as d2 from q, pts), r as (select *, row_number() over (partition by qid order by d2, o_orderkey) as rk from d)
select qid, o_orderkey as pid, cast(d2 as bigint) as d2, cast(rk as int) as rk from r where rk <= {k}"""


def filter_events(h: int, n: int, frac: float) -> str:
    return f"with {pts('events', h, 'event_type')}, {w(h, n, frac)} select qid, count(*) as cnt from w join pts on px between x0 and x1 and py between y0 and y1 where event_type = 'purchase' group by qid"


def cell_join(h: int) -> str:
    return f"with a as (with {pts('orders', h)} select z >> 2 as node, count(*) as n_orders from pts group by 1), b as (with {pts('uniform', h)} select z >> 2 as node, count(*) as n_items from pts group by 1) select node, n_orders, n_items, n_orders * n_items as pairs from a join b using (node)"


def box_join(h: int) -> str:
    return f"with {pts('embed', h)} select a.vec_id as a, count(*) as n from pts a join pts b on abs(a.px - b.px) <= 1 and abs(a.py - b.py) <= 1 and a.vec_id < b.vec_id group by 1"


def asof_cell(h: int) -> str:
    return f"with {pts('events', h)} select event_id, lag(event_id) over (partition by z >> {2 * (h - 4)} order by event_id) as before from pts"


def distinct_cells(name: str, h: int) -> str:
    return f"with {pts(name, h)} select " + ", ".join(f"count(distinct z >> {2 * (h - k)}) as l{k}" for k in range(h + 1)) + " from pts"


def cell3(engine: str, axis: int) -> str:
    value = [("datediff(to_date(l_shipdate), date'1995-01-01')" if engine == "spark" else "date_diff('day', date '1995-01-01', cast(l_shipdate as date))", "2560e0"), ("l_extendedprice", "106000e0"), ("l_quantity", "51e0")][axis]
    return f"least(7, greatest(0, cast(floor(cast({value[0]} as double) * 8e0 / {value[1]}) as bigint)))"


COUNTS_3D = f"select {cell3('duckdb', 0)} as x, {cell3('duckdb', 1)} as y, {cell3('duckdb', 2)} as w, count(*) as n from lineitem group by 1, 2, 3"


def nodes_3d(h: int) -> str:
    """Points per node of a three-axis hierarchy, all levels."""
    cells = ", ".join(f"{cell3('duckdb', a)} as c{a}" for a in range(3))
    z = " + ".join(f"((c{a} >> {i}) & 1) * {1 << (3 * i + 2 - a)}" for a in range(3) for i in range(h))
    levels = " union all ".join(f"select cast({k} as int) as level, z >> {3 * (h - k)} as prefix from z" for k in range(h + 1))
    return f"with c as (select {cells} from lineitem), z as (select {z} as z from c), u as ({levels}) select level, cast(prefix as bigint) as prefix, count(*) as n from u group by 1, 2"
