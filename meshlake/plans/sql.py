"""SQL twins in DuckDB: common table expressions with their dependencies, put together for each query."""

from __future__ import annotations

from .workloads import BITS, FILES, LEVELS, LIMIT, PROCS, TREES

Q = 1 << (BITS + LEVELS)


def _fine(v: str, low: str, width: str) -> str:
    return f"(greatest(0, least(({v}) - {low}, ({width}) - 1)) * {Q} // ({width}))::int"


CTES: dict[str, tuple[str, tuple[str, ...]]] = {}


def cte(name: str, body: str, *needs: str) -> str:
    CTES[name] = (body, needs)
    return name


cte(
    "curve0",
    f"""select x.range::bigint as x, y.range::bigint as y, z.range::bigint as z, {BITS - 1} as i, 0::bigint as sfc, 0::bigint as e, 0::bigint as d from range({1 << BITS}) x, range({1 << BITS}) y, range({1 << BITS}) z
  union all
  select x, y, z, i - 1, sfc * 8 + w, xor(e, ((g << s) | (g >> (3 - s))) & 7), (d + [0, 1, 1, 2, 2, 1, 1, 0][w + 1] + 1) % 3 from (
    select *, case when w = 0 then 0 else xor(2 * ((w - 1) // 2), (w - 1) // 2) end as g from (
      select *, xor(xor(r, r >> 1), r >> 2) as w from (
        select *, ((t >> s) | (t << (3 - s))) & 7 as r from (
          select *, xor(e, ((x >> i) & 1) + 2 * ((y >> i) & 1) + 4 * ((z >> i) & 1)) as t, (d + 1) % 3 as s from curve0 where i >= 0))))""",
)
cte("curve", "select x, y, z, sfc from curve0 where i = -1", "curve0")
cte("pts_lineitem", f"select {_fine('round(l_extendedprice * 100)::bigint', '0', '10500000')} as fx, {_fine(chr(100) + 'ate_diff(' + chr(39) + 'day' + chr(39) + ', date ' + chr(39) + '1995-01-01' + chr(39) + ', l_shipdate::date)', '0', '2560')} as fy, {_fine('l_quantity::bigint', '1', '50')} as fz, 1::bigint as v1, l_quantity::bigint as v2, round(l_extendedprice * 100)::bigint as v3, round(l_discount * 100)::bigint as v4 from lineitem")
cte("pts_events", f"select {_fine('floor(epoch(ts - timestamp ' + chr(39) + '2024-01-01' + chr(39) + '))::bigint', '0', '2592000')} as fx, {_fine('user_id', '0', '(select max(user_id) + 1 from events)')} as fy, {_fine('round(value * 100)::bigint', '0', '50000')} as fz, 1::bigint as v1, round(value * 100)::bigint as v2, round(value * 100)::bigint as v3, round(value * 100)::bigint as v4 from events")
cte("pts_orders", f"select {_fine('date_diff(' + chr(39) + 'day' + chr(39) + ', date ' + chr(39) + '1995-01-01' + chr(39) + ', o_orderdate::date)', '0', '2560')} as fx, {_fine('round(o_totalprice * 100)::bigint', '0', '50000000')} as fy, {_fine('o_custkey', '0', '(select max(o_custkey) + 1 from orders)')} as fz, 1::bigint as v1, round(o_totalprice * 100)::bigint as v2, (o_orderstatus = 'F')::bigint as v3, (o_orderstatus = 'O')::bigint as v4 from orders")
cte("pts_documents", f"select {_fine('d.doc_id', '0', '(select max(doc_id) + 1 from documents)')} as fx, {_fine('d.n_chars', '0', '(select max(n_chars) + 1 from documents)')} as fy, (d.doc_id % {Q})::int as fz, (l.quality = 1)::bigint as v1 from documents d join labels l on d.doc_id = l.doc_id")

_PATH = " + ".join(f"(case when level > {k} then (((ix >> {k}) & 1) + 2 * ((iy >> {k}) & 1) + 4 * ((iz >> {k}) & 1)) << {3 * k} else 0 end)" for k in range(LEVELS))


def trees_of(t: str, criterion: str = f"n > {LIMIT}", suffix: str = "", v: tuple[str, ...] = ("sum(v1)", "sum(v2)", "sum(v3)", "sum(v4)")) -> None:
    s = suffix or t
    names = [f"v{i + 1}" for i in range(len(v))]
    sums = ", ".join(f"{x} as {n}" for x, n in zip(v, names, strict=True))
    cte(f"tot_{s}", f"select level::bigint as level, (fx >> ({LEVELS} - level)::int)::bigint as ix, (fy >> ({LEVELS} - level)::int)::bigint as iy, (fz >> ({LEVELS} - level)::int)::bigint as iz, count(*) as n, {sums} from pts_{t}, range({LEVELS + 1}) r(level) group by 1, 2, 3, 4", f"pts_{t}")
    cte(f"ref_{s}", f"select * from tot_{s} where level < {LEVELS} and {criterion}", f"tot_{s}")
    cte(f"ex_{s}", f"select 0::bigint as level, x as ix, y as iy, z as iz from curve union all select level + 1, ix * 2 + (o & 1), iy * 2 + ((o >> 1) & 1), iz * 2 + (o >> 2) from ref_{s}, range(8) t(o)", f"ref_{s}", "curve")
    zero = ", ".join(f"coalesce(t.{n}, 0) as {n}" for n in names)
    cte(f"cells0_{s}", f"select c.sfc, e.level, e.ix, e.iy, e.iz, coalesce(t.n, 0) as n, (r.level is not null)::int as refined, {zero} from ex_{s} e left join tot_{s} t using (level, ix, iy, iz) left join ref_{s} r using (level, ix, iy, iz) join curve c on c.x = e.ix >> e.level::int and c.y = e.iy >> e.level::int and c.z = e.iz >> e.level::int", f"ex_{s}", f"tot_{s}", f"ref_{s}", "curve")
    cte(f"cells_{s}", f"select *, {_PATH} as path, case when level > 0 then ({_PATH}) & 7 end as child from cells0_{s}", f"cells0_{s}")
    cte(f"trees_{s}", f"select *, 36 + 4 * depth + 264 * nodes as bytes from (select sfc, max(case when refined = 1 then level + 1 else 0 end) as depth, sum(refined) as nodes from cells_{s} group by sfc)", f"cells_{s}")
    cte(f"nodes_{s}", f"select sfc, level + 1 as level, path, row_number() over (partition by sfc, level order by path) - 1 as node_no from cells_{s} where refined = 1", f"cells_{s}")


trees_of("lineitem")
trees_of("events", v=("sum(v1)", "sum(v2)", "min(v3)", "max(v4)"))
trees_of("orders")
trees_of("lineitem", "v2 > 100", "heavy")
trees_of("documents", "v1 > 1", v=("sum(v1)",))


def procs(name: str, n: int, trees: int = TREES) -> str:
    return cte(f"procs_{name}", f"select p as proc, p * {trees} // {n} as sfc_lo, (p + 1) * {trees} // {n} as sfc_hi from range({n}) t(p)")


def first_level(name: str, proc_name: str, n: int, m: int, strategy: str, trees: int = TREES) -> None:
    """first_<name> and groups_<name>."""
    p = f"procs_{proc_name}"
    if strategy == "object":
        body = f"select f as file_id, f * {trees} // {m} as sfc_lo, (f + 1) * {trees} // {m} as sfc_hi from range({m}) t(f)"
    elif n >= m:
        body = f"select f as file_id, p.sfc_lo, coalesce(lead(p.sfc_lo) over (order by f), {trees}) as sfc_hi from range({m}) t(f) join {p} p on p.proc = (f * {n} + {m} - 1) // {m}"
    else:
        body = f"select f as file_id, sfc_lo + j * (sfc_hi - sfc_lo) // k as sfc_lo, sfc_lo + (j + 1) * (sfc_hi - sfc_lo) // k as sfc_hi from (select f, p.sfc_lo, p.sfc_hi, row_number() over (partition by p.proc order by f) - 1 as j, count(*) over (partition by p.proc) as k from range({m}) t(f) join {p} p on p.proc = f * {n} // {m})"
    cte(f"files_{name}", body, p)
    cte(f"first_{name}", f"select f.*, p.proc as first_proc from files_{name} f left join {p} p on f.sfc_lo < f.sfc_hi and p.sfc_lo < p.sfc_hi and p.sfc_lo <= f.sfc_lo and f.sfc_lo < p.sfc_hi", f"files_{name}", p)
    cte(f"groups_{name}", f"select f.file_id, p.proc, greatest(f.sfc_lo, p.sfc_lo) as sfc_lo, least(f.sfc_hi, p.sfc_hi) as sfc_hi from first_{name} f, {p} p where f.sfc_lo < p.sfc_hi and p.sfc_lo < f.sfc_hi", f"first_{name}", p)


procs("n", PROCS)
first_level("object", "n", PROCS, FILES, "object")
first_level("process", "n", PROCS, FILES, "process")
first_level("single", "n", PROCS, 1, "object")
first_level("each", "n", PROCS, PROCS, "process")
procs("uneven", 4, 10)
first_level("uneven_object", "uneven", 4, 3, "object", 10)
first_level("uneven_process", "uneven", 4, 3, "process", 10)
procs("few", 4)
first_level("few_object", "few", 4, 10, "object")
first_level("few_process", "few", 4, 10, "process")
cte("procs_given", "select * from (values (0, 0, 12), (1, 12, 24), (2, 24, 36), (3, 36, 48), (4, 48, 60), (5, 60, 72), (6, 72, 86), (7, 86, 100)) t(proc, sfc_lo, sfc_hi)")
first_level("given_object", "given", 8, 4, "object", 100)
first_level("given_process", "given", 8, 4, "process", 100)


def second(name: str, trees: str, mapping: str) -> str:
    return cte(f"second_{name}", f"select g.file_id, g.proc, t.sfc, coalesce(sum(t.bytes) over (partition by g.file_id order by t.sfc rows between unbounded preceding and 1 preceding), 0) as \"offset\", t.bytes from trees_{trees} t join groups_{mapping} g on t.sfc >= g.sfc_lo and t.sfc < g.sfc_hi", f"trees_{trees}", f"groups_{mapping}")


second("lineitem", "lineitem", "object")
second("events", "events", "object")
second("single", "lineitem", "single")
second("each", "lineitem", "each")


def trace(name: str, trees: str, placed: str, per: int) -> str:
    array = 32 if per == 9 else 256
    base = f"select t.sfc, t.depth, t.nodes, s.proc, s.file_id, s.\"offset\" as o, 2 + (t.depth > 0)::int + t.nodes * {per} as cnt from trees_{trees} t join second_{placed} s on t.sfc = s.sfc"
    cte(f"tr0_{name}", f"select *, coalesce(sum(cnt) over (partition by proc order by sfc rows between unbounded preceding and 1 preceding), 0) as prior from ({base})", f"trees_{trees}", f"second_{placed}")
    cte(f"tr1_{name}", f"select proc, prior + i as seq, 'write' as op, file_id, o, depth, i, 2 + (depth > 0)::int as head, (i - 2 - (depth > 0)::int) // {per} as node, (i - 2 - (depth > 0)::int) % {per} as part from (select *, unnest(range(cnt::bigint)) as i from tr0_{name})", f"tr0_{name}")
    return cte(
        f"trace_{name}",
        f"select proc, seq, op, file_id, o + case when i = 0 then 0 when i = 1 then 32 when i < head then 36 else 36 + 4 * depth + node * 264 + part * {array} end as \"offset\", case when i = 0 then 32 when i = 1 then 4 when i < head then depth * 4 when part = {per - 1} then 8 else {array} end as length from tr1_{name}", f"tr1_{name}",
    )


trace("lineitem", "lineitem", "lineitem", 9)
trace("single", "lineitem", "single", 9)
trace("lineitem_node", "lineitem", "lineitem", 2)
trace("events", "events", "events", 9)
trace("events_node", "events", "events", 2)
cte("log", "select user_id % 16 as proc, event_id as seq, ts, case when event_type in ('view', 'click') then 'read' else 'write' end as op, 0 as file_id, round(value * 100)::bigint + 1 as length from events")
cte("placed_log", "select *, proc * 1000000000000 + coalesce(sum(length) over (partition by proc order by seq rows between unbounded preceding and 1 preceding), 0) as \"offset\" from log", "log")
cte("turns", "select conv_id % 16 as proc, row_number() over o - 1 as seq, 'read' as op, conv_id % 16 as file_id, coalesce(sum(strlen(text)) over (partition by conv_id % 16 order by conv_id, turn rows between unbounded preceding and 1 preceding), 0) as \"offset\", strlen(text) as length from conversations window o as (partition by conv_id % 16 order by conv_id, turn)")


def runs(trace_name: str) -> str:
    """runs_<trace>: requests with their run; whole_<trace>: one row a run."""
    cte(f"runs0_{trace_name}", f"select *, case when lag(\"offset\" + length) over o = \"offset\" and lag(op) over o = op then 0 else 1 end as fresh from {trace_name} where length > 0 window o as (partition by proc, file_id order by seq)", trace_name)
    cte(f"runs_{trace_name}", f"select *, sum(fresh) over (partition by proc, file_id order by seq rows unbounded preceding) as run from runs0_{trace_name}", f"runs0_{trace_name}")
    return cte(f"whole_{trace_name}", f"select proc, file_id, op, run, min(\"offset\") as start, sum(length) as total, max(\"offset\" + length) as stop, count(*) as requests from runs_{trace_name} group by all", f"runs_{trace_name}")


for _t in ("trace_lineitem", "trace_events", "trace_events_node", "trace_single", "turns"):
    runs(_t)


def build(body: str, columns: str, *needs: str) -> str:
    """The query ``body`` over the expressions it needs, with its columns cast to the declared types."""
    done: list[str] = []

    def visit(name: str) -> None:
        if name not in done:
            for n in CTES[name][1]:
                visit(n)
            if name not in done:
                done.append(name)

    for n in needs:
        visit(n)
    parts = [f"{n} as (\n  {CTES[n][0]}\n)" for n in done] + [f"result as (\n  {body}\n)"]
    listed = [c.strip().split(" ") for c in columns.split(",")]
    return "with recursive " + ", ".join(parts) + "\nselect " + ", ".join(f'"{c}"::{t} as "{c}"' for c, t in listed) + " from result"
