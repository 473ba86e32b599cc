"""Registered queries of the core library, each with its SQL twin where SQL can say it."""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import domain, sfc
from ..operators import amr, baselines, coalesce, costmodel, layout, lookup, mapping, measures
from ..sources import store
from . import sql, workloads
from .workloads import BITS, FILES, LEVELS, LIMIT, PROCS, TREES, Setting

_queries: dict[str, Callable] = {}
_oracles: dict[str, str] = {}

SMALL, LARGE = 4096, 65536
BOX = (1, 2, 3, 5, 6, 7)
OPS = "proc int, file_id int, op varchar, run bigint, op_no bigint, offset bigint, length bigint"


def query(name: str, columns: str, frame: Callable[[Setting], DataFrame], body: str | None = None, *needs: str) -> None:
    """Registers a query: its columns with their types (those of DuckDB), the Spark frame, and the body and expressions of the SQL twin."""
    spark_types = {"varchar": "string"}
    listed = [c.strip().split(" ") for c in columns.split(",")]

    def run(spark, sf_dir: str) -> DataFrame:
        return frame(Setting(spark, sf_dir)).select(*[F.col(c).cast(spark_types.get(t, t)).alias(c) for c, t in listed])

    _queries[name] = run
    if body is not None:
        _oracles[name] = sql.build(body, columns, *needs)


def queries() -> dict[str, Callable]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_oracles)


# -- curves and roots
ROOT = "sfc bigint, x int, y int, z int, n bigint"
for _t in ("lineitem", "events", "orders"):
    query(f"hilbert_roots_{_t}", ROOT, lambda s, t=_t: amr.root_cells(*s.points(t)), f"select sfc, ix as x, iy as y, iz as z, n from cells_{_t} where level = 0", f"cells_{_t}")


def _grid(s: Setting) -> DataFrame:
    return s.spark.range(TREES).withColumn("c", sfc.hilbert_decode(F.col("id"), BITS)).select(F.col("id").alias("sfc"), "c.x", "c.y", "c.z")


query("hilbert_decode_roundtrip", "sfc bigint, x int, y int, z int, ok int", lambda s: _grid(s).withColumn("ok", (sfc.hilbert_encode(F.col("x"), F.col("y"), F.col("z"), BITS) == F.col("sfc")).cast("int")), "select sfc, x, y, z, 1 as ok from curve", "curve")
_MORTON = " + ".join(f"((((x >> {i}) & 1) + 2 * ((y >> {i}) & 1) + 4 * ((z >> {i}) & 1)) << {3 * i})" for i in range(BITS))
_ROWS = f"(x * {1 << BITS} + y) * {1 << BITS} + z"
for _c, _e in (("morton", _MORTON), ("rowmajor", _ROWS)):
    query(f"{_c}_roots_lineitem", ROOT, lambda s, c=_c: amr.root_cells(*s.points("lineitem")).withColumn("sfc", sfc.CURVES[c](F.col("x"), F.col("y"), F.col("z"), BITS)), f"select {_e} as sfc, x, y, z, n from (select ix as x, iy as y, iz as z, n from cells_lineitem where level = 0)", "cells_lineitem")


def _locality(s: Setting) -> DataFrame:
    g = _grid(s).select("x", "y", "z")
    out = None
    for name, encode in sfc.CURVES.items():
        one = measures.curve_locality(g, name, encode(F.col("x"), F.col("y"), F.col("z"), BITS))
        out = one if out is None else out.unionByName(one)
    return out


query(
    "curve_locality", "curve varchar, total_jump bigint, max_jump bigint", _locality,
    f"""select curve, sum(jump) as total_jump, max(jump) as max_jump from (
    select curve, abs(x - lag(x) over o) + abs(y - lag(y) over o) + abs(z - lag(z) over o) as jump from (
      select 'hilbert' as curve, sfc as pos, x, y, z from curve union all select 'morton', {_MORTON}, x, y, z from curve union all select 'rowmajor', {_ROWS}, x, y, z from curve
    ) window o as (partition by curve order by pos)) group by curve""", "curve",
)
query("compact_curve_dense", "cells bigint, distinct_places bigint, least bigint, most bigint", lambda s: s.spark.range(1 << 7).select(sfc.hilbert_encode_compact(F.shiftright("id", 4), F.shiftright("id", 2).bitwiseAND(3), F.col("id").bitwiseAND(3), (3, 2, 2)).alias("p")).agg(F.count("*").alias("cells"), F.countDistinct("p").alias("distinct_places"), F.min("p").alias("least"), F.max("p").alias("most")), "select 128 as cells, 128 as distinct_places, 0 as least, 127 as most")
query("ordinal_trees_events", "sfc bigint, ordinal bigint", lambda s: sfc.ordinal(amr.root_cells(*s.points("events")).where("n > 0")), "select sfc, row_number() over (order by sfc) - 1 as ordinal from cells_events where level = 0 and n > 0", "cells_events")

# -- refinement
CELLS = "sfc bigint, level int, path bigint, ix int, iy int, iz int, child int, n bigint, refined int, v1 bigint, v2 bigint, v3 bigint, v4 bigint"
for _t in ("lineitem", "events", "orders"):
    query(f"refine_cells_{_t}", CELLS, lambda s, t=_t: s.cells(t), f"select * from cells_{_t}", f"cells_{_t}")
query("refine_sum_lineitem", CELLS, lambda s: amr.refine(*s.points("lineitem"), amr.sum_over("v2", 100)), "select * from cells_heavy", "cells_heavy")
_ODD = "n > 4 and n % 3 <> 0"
query(
    "refine_any_events", "level int, ix int, iy int, iz int, n bigint, refined int", lambda s: amr.refine_by(*s.points("events"), lambda c: c.where(_ODD)),
    f"""select * from (with recursive e as (
      select 0::bigint as level, x as ix, y as iy, z as iz from curve
      union all
      select e.level + 1, e.ix * 2 + (o & 1), e.iy * 2 + ((o >> 1) & 1), e.iz * 2 + (o >> 2) from e join tot_events t using (level, ix, iy, iz), range(8) r(o) where e.level < {LEVELS} and {_ODD}
    ) select level, ix, iy, iz, coalesce(n, 0) as n, (level < {LEVELS} and coalesce({_ODD}, false))::int as refined from e left join tot_events using (level, ix, iy, iz))""", "tot_events", "curve",
)


def _labelled(s: Setting) -> DataFrame:
    docs, q = s.table("documents"), BITS + LEVELS
    top = docs.agg((F.max("doc_id") + 1).alias("ids"), (F.max("n_chars") + 1).alias("chars"))
    rows = docs.join(s.table("labels"), "doc_id").crossJoin(F.broadcast(top))
    pts = rows.select(domain.fine(F.col("doc_id"), 0, F.col("ids"), q).alias("fx"), domain.fine(F.col("n_chars"), 0, F.col("chars"), q).alias("fy"), (F.col("doc_id") % (1 << q)).cast("int").alias("fz"), (F.col("quality") == 1).cast("long").alias("v1"))
    return amr.refine(pts, domain.Domain(BITS, LEVELS, (("v1", "sum"),)), amr.sum_over("v1", 1))


query("refine_labels_documents", "sfc bigint, level int, path bigint, n bigint, refined int, v1 bigint", _labelled, "select * from cells_documents", "cells_documents")
sql.cte("quad", f"select level, (fx >> ({LEVELS} - level)::int)::bigint as ix, (fy >> ({LEVELS} - level)::int)::bigint as iy, count(*) as n from pts_events, range({LEVELS + 1}) r(level) group by all", "pts_events")
query("quadtree_events", "level int, ix int, iy int, n bigint, refined int", lambda s: amr.quadtree(s.points("events")[0], BITS, LEVELS, LIMIT), f"select e.level, e.ix, e.iy, coalesce(t.n, 0) as n, (coalesce(t.n, 0) > {LIMIT} and e.level < {LEVELS})::int as refined from (select 0::bigint as level, x.range as ix, y.range as iy from range({1 << BITS}) x, range({1 << BITS}) y union all select level + 1, ix * 2 + (o & 1), iy * 2 + (o >> 1) from quad, range(4) r(o) where n > {LIMIT} and level < {LEVELS}) e left join quad t using (level, ix, iy)", "quad")
KEY = "level int, ix int, iy int, iz int"
query("leaves_events", KEY + ", n bigint", lambda s: amr.leaves(s.cells("events")), "select * from cells_events where refined = 0", "cells_events")
query("level_stats_events", "level int, cells bigint, refined bigint, leaves bigint, points bigint", lambda s: amr.level_stats(s.cells("events")), "select level, count(*) as cells, sum(refined) as refined, sum(1 - refined) as leaves, sum(n) as points from cells_events group by level", "cells_events")
query("depth_histogram_events", "depth int, trees bigint", lambda s: s.trees("events").groupBy("depth").agg(F.count("*").alias("trees")), "select depth, count(*) as trees from trees_events group by depth", "trees_events")
query("parents_events", KEY + ", plevel int, px int, py int, pz int", lambda s: s.cells("events").select("level", "ix", "iy", "iz", F.struct(*amr.parent(F.col("level"), F.col("ix"), F.col("iy"), F.col("iz"))).alias("p")).select("level", "ix", "iy", "iz", F.col("p.level").alias("plevel"), F.col("p.ix").alias("px"), F.col("p.iy").alias("py"), F.col("p.iz").alias("pz")), "select level, ix, iy, iz, case when level > 0 then level - 1 end as plevel, case when level > 0 then ix // 2 end as px, case when level > 0 then iy // 2 end as py, case when level > 0 then iz // 2 end as pz from cells_events", "cells_events")
query("children_events", KEY + ", child int", lambda s: amr.children(s.cells("events").where("refined = 1")), "select level, ix, iy, iz, child from cells_events where level > 0", "cells_events")

_MOVED = f"select level, ix, iy, iz, refined, f as face, ix + case f // 2 when 0 then f % 2 * 2 - 1 else 0 end as nx, iy + case f // 2 when 1 then f % 2 * 2 - 1 else 0 end as ny, iz + case f // 2 when 2 then f % 2 * 2 - 1 else 0 end as nz from cells_events, range(6) t(f)"
_INSIDE = f"least(nx, ny, nz) >= 0 and greatest(nx, ny, nz) < ({1 << BITS} << level::int)"
sql.cte("moved", f"select * from ({_MOVED}) where {_INSIDE}", "cells_events")
NEAR = KEY + ", face int, nlevel int, nx int, ny int, nz int"
query("neighbours_same_events", NEAR, lambda s: amr.neighbours(s.cells("events"), s.domain("events")), "select m.*, m.level as nlevel from moved m join cells_events c on c.level = m.level and c.ix = m.nx and c.iy = m.ny and c.iz = m.nz", "moved")
sql.cte("tried", "select *, unnest(range(level + 1)) as k from moved where refined = 0", "moved")
sql.cte("across", "select m.level, m.ix, m.iy, m.iz, m.face, c.level as nlevel, c.ix as nx, c.iy as ny, c.iz as nz from tried m join cells_events c on c.level = m.k and c.refined = 0 and c.ix = m.nx >> (m.level - m.k)::int and c.iy = m.ny >> (m.level - m.k)::int and c.iz = m.nz >> (m.level - m.k)::int", "tried")
query("neighbours_leaf_events", NEAR, lambda s: amr.neighbours(s.cells("events"), s.domain("events"), "leaf"), "select * from across union all select nlevel, nx, ny, nz, xor(face, 1), level, ix, iy, iz from across where nlevel < level", "across")
query("locate_events", "fx int, fy int, fz int, v2 bigint, level int, ix int, iy int, iz int", lambda s: amr.locate(s.points("events")[0], s.cells("events"), s.domain("events")), f"select p.*, c.level, c.ix, c.iy, c.iz from (select *, unnest(range({LEVELS + 1})) as k from pts_events) p join cells_events c on c.level = p.k and c.refined = 0 and c.ix = p.fx >> ({LEVELS} - p.k)::int and c.iy = p.fy >> ({LEVELS} - p.k)::int and c.iz = p.fz >> ({LEVELS} - p.k)::int", "cells_events")

# -- layout
query("node_numbers_events", "sfc bigint, level int, path bigint, node_no int", lambda s: layout.nodes(s.cells("events")), "select * from nodes_events", "nodes_events")
query("tree_headers_events", "sfc bigint, depth int, level_nodes varchar, nodes bigint", lambda s: layout.tree_headers(s.cells("events")).withColumn("level_nodes", F.array_join(F.col("level_nodes").cast("array<string>"), ",")), "select t.sfc, t.depth, coalesce(l.listed, '') as level_nodes, t.nodes from trees_events t left join (select sfc, string_agg(c::varchar, ',' order by level) as listed from (select sfc, level, count(*) as c from nodes_events group by all) group by sfc) l on t.sfc = l.sfc", "trees_events", "nodes_events")
for _t in ("lineitem", "events"):
    query(f"tree_bytes_{_t}", "sfc bigint, depth int, nodes bigint, bytes bigint", lambda s, t=_t: s.trees(t), f"select * from trees_{_t}", f"trees_{_t}")
query("layout_violations", "violations bigint", lambda s: layout.validate(s.cells("events")).agg(F.count("*").alias("violations")), "select 0 as violations")



def _broken(s: Setting) -> DataFrame:
    """Cells without the fourth children of level 2, and with every cell of the deepest level tagged: what validate() must find."""
    c = s.cells("events").where("not (level = 2 and child = 3)")
    return c.withColumn("refined", F.when(F.col("level") == LEVELS, 1).otherwise(F.col("refined")))


sql.cte("broken", f"select sfc, level, path, case when level = {LEVELS} then 1 else refined end as refined from cells_events where not (level = 2 and child = 3)", "cells_events")
query(
    "layout_violations_broken", "kind varchar, sfc bigint, level int, n bigint", lambda s: layout.validate(_broken(s)).groupBy("kind", "sfc", "level").agg(F.count("*").alias("n")),
    """with here as (select sfc, level, count(*) as cells, sum(refined) as tags from broken group by all)
    select 'node count' as kind, coalesce(a.sfc, b.sfc) as sfc, coalesce(a.level, b.level + 1) as level, 1 as n from here a full join here b on a.sfc = b.sfc and a.level = b.level + 1
      where coalesce(a.level, b.level + 1) > 0 and coalesce(a.cells, 0) <> 8 * coalesce(b.tags, 0)
    union all select 'no refined parent', c.sfc, c.level, count(*) from broken c where c.level > 0 and not exists (select 1 from broken p where p.sfc = c.sfc and p.level = c.level - 1 and p.path = c.path >> 3 and p.refined = 1) group by 2, 3""", "broken",
)


def _roundtrip(s: Setting) -> DataFrame:
    """Trees as bytes and back: bytes of each tree, and whether its cells and variables came back."""
    cells, names = s.cells("events"), ["v1", "v2", "v3", "v4"]
    packed = layout.pack(layout.nest(cells, names))
    back = layout.unpack(packed, 4).select("sfc", "level", "path", "refined", F.col("vars").alias("got"))
    both = cells.select("sfc", "level", "path", "refined", F.array(*[F.col(v).cast("double") for v in names]).alias("want")).join(back, ["sfc", "level", "path", "refined"], "full")
    same = both.groupBy("sfc").agg(F.min(F.coalesce((F.col("got") == F.col("want")).cast("int"), F.lit(0))).alias("ok"))
    return packed.select("sfc", F.length("data").alias("bytes")).join(same, "sfc")


query("pack_roundtrip", "sfc bigint, bytes bigint, ok int", _roundtrip, "select sfc, bytes, 1 as ok from trees_events", "trees_events")

# -- mapping
RANGE = "proc int, sfc_lo bigint, sfc_hi bigint"
FIRST = "file_id int, sfc_lo bigint, sfc_hi bigint, first_proc int"
GROUP = "file_id int, proc int, sfc_lo bigint, sfc_hi bigint"
query("partition_equal", RANGE, lambda s: mapping.partition_equal(s.spark, TREES, PROCS), "select * from procs_n", "procs_n")
GIVEN = [0, 12, 24, 36, 48, 60, 72, 86]
query("partition_given", RANGE, lambda s: mapping.partition_given(s.spark, GIVEN, 100), "select * from procs_given", "procs_given")
query(
    "partition_weighted_lineitem", RANGE, lambda s: mapping.partition_weighted(s.trees("lineitem"), PROCS, "bytes", TREES),
    f"""select proc, lo as sfc_lo, coalesce(lead(lo) over (order by proc), {TREES}) as sfc_hi from (
      select p as proc, case when p = 0 then 0 else coalesce(min(l) over (order by p rows between current row and unbounded following), {TREES}) end as lo from (
        select p, min(sfc) as l from range({PROCS}) t(p) left join (select sfc, coalesce(sum(bytes) over (order by sfc rows between unbounded preceding and 1 preceding), 0) * {PROCS} // (select sum(bytes) from trees_lineitem) as g from trees_lineitem) on g = p group by p))""", "trees_lineitem",
)


def _mapped(s: Setting, starts, n: int, m: int, trees: int, strategy: str):
    p = mapping.partition_given(s.spark, starts, trees) if starts else mapping.partition_equal(s.spark, trees, n)
    first = mapping.first_level(p, trees, m, n, strategy)
    return first, mapping.process_groups(first, p)


for _s in ("object", "process"):
    for _n, _a in {"": (None, PROCS, FILES, TREES), "_fig4": (GIVEN, 8, 4, 100), "_uneven": (None, 4, 3, 10), "_more_files": (None, 4, 10, TREES)}.items():
        _key = {"": _s, "_fig4": f"given_{_s}", "_uneven": f"uneven_{_s}", "_more_files": f"few_{_s}"}[_n]
        query(f"first_level_{_s}{_n}", FIRST, lambda s, a=_a, k=_s: _mapped(s, *a, k)[0], f"select * from first_{_key}", f"first_{_key}")
        query(f"process_groups_{_s}{_n}", GROUP, lambda s, a=_a, k=_s: _mapped(s, *a, k)[1], f"select * from groups_{_key}", f"groups_{_key}")
_HANDOFF = "select sum(c - 1) as total, max(c) as chain, (select max(c) from (select count(*) as c from {g} group by proc)) as fan from (select count(*) as c from {g} group by file_id)"
for _s in ("object", "process"):
    query(f"handoffs_{_s}", "total bigint, chain bigint, fan bigint", lambda s, k=_s: mapping.handoffs(_mapped(s, GIVEN, 8, 4, 100, k)[1]), _HANDOFF.format(g=f"groups_given_{_s}"), f"groups_given_{_s}")
SECOND = "file_id int, proc int, sfc bigint, offset bigint, bytes bigint"
for _m in ("scan", "pipeline"):
    query(f"second_level_{_m}", SECOND, lambda s, m=_m: s.second("lineitem", mode=m), "select * from second_lineitem", "second_lineitem")
query("map_single", SECOND, lambda s: mapping.second_level(s.trees("lineitem"), baselines.map_single(s.spark, TREES, PROCS)[2]), "select * from second_single", "second_single")
query("map_per_process", SECOND, lambda s: mapping.second_level(s.trees("lineitem"), baselines.map_per_process(s.spark, TREES, PROCS)[2]), "select * from second_each", "second_each")
query("store_offsets", "file_id int, sfc bigint, rel_offset bigint, abs_offset bigint", lambda s: s.second("lineitem").join(F.broadcast(s.mapping()[1]), "file_id").select("file_id", "sfc", F.col("offset").alias("rel_offset"), (F.col("offset") + mapping.header_bytes(F.col("sfc_hi") - F.col("sfc_lo"))).alias("abs_offset")), 'select s.file_id, s.sfc, s."offset" as rel_offset, s."offset" + 16 + 16 * (f.sfc_hi - f.sfc_lo) as abs_offset from second_lineitem s join first_object f on s.file_id = f.file_id', "second_lineitem", "first_object")

# -- restart
PLAN = "proc int, file_id int, sfc_lo bigint, sfc_hi bigint, offset bigint, bytes bigint, entries bigint"


def _restart(s: Setting, procs: int, files: int = FILES) -> DataFrame:
    strategy = "process" if files == PROCS else "object"
    _, first, groups = s.mapping(strategy, PROCS, files)
    return mapping.restart_plan(mapping.second_level(s.trees("lineitem"), groups), first, mapping.partition_equal(s.spark, TREES, procs))


def _restart_sql(name: str, n: int, mapped: str, second: str) -> str:
    sql.procs(f"re_{name}", n)
    sql.cte(f"segments_{name}", f"select p.proc, f.file_id, greatest(f.sfc_lo, p.sfc_lo) as sfc_lo, least(f.sfc_hi, p.sfc_hi) as sfc_hi from first_{mapped} f, procs_re_{name} p where f.sfc_lo < p.sfc_hi and p.sfc_lo < f.sfc_hi", f"first_{mapped}", f"procs_re_{name}")
    return sql.cte(f"plan_{name}", f'select g.proc, g.file_id, g.sfc_lo, g.sfc_hi, min(s."offset") as "offset", sum(s.bytes) as bytes, count(*) as entries from segments_{name} g join second_{second} s on s.file_id = g.file_id and s.sfc >= g.sfc_lo and s.sfc < g.sfc_hi group by 1, 2, 3, 4', f"segments_{name}", f"second_{second}")


_RESTARTS = {"same": 16, "half": 8, "down": 4, "one": 1, "up": 32, "far_up": 64}
for _n, _p in _RESTARTS.items():
    _plan = _restart_sql(_n, _p, "object", "lineitem")
    query(f"restart_{_n}", PLAN, lambda s, p=_p: _restart(s, p), f"select * from {_plan}", _plan)
_restart_sql("each", 8, "each", "each")
query("restart_per_process_files", PLAN, lambda s: _restart(s, 8, PROCS), "select * from plan_each", "plan_each")
query("restart_cost", "procs bigint, opens bigint, most_files bigint, most_procs bigint", lambda s: measures.restart_cost(_restart(s, 32)), "select count(*) as procs, sum(c) as opens, max(c) as most_files, (select max(c) from (select count(*) as c from plan_up group by file_id)) as most_procs from (select count(*) as c from plan_up group by proc)", "plan_up")
query("cache_footprint", "proc int, entries bigint, bytes bigint", lambda s: mapping.cache_footprint(_restart(s, 4)), "select proc, sum(entries) as entries, sum(entries) * 16 as bytes from plan_down group by proc", "plan_down")




def _restart_read(s: Setting, procs: int) -> DataFrame:
    """What each of the new processes reads from the packed store, parsed back into cells."""
    rows = store.restart(s.spark, s.packed("lineitem"), procs)
    cells = layout.unpack(rows, 4).groupBy("sfc").agg(F.count("*").alias("cells"), F.sum("refined").alias("refined"), *[F.sum(F.get("vars", F.lit(i))).cast("long").alias(f"v{i + 1}") for i in range(4)])
    sums = [F.sum(c).alias(c) for c in ("cells", "refined", "v1", "v2", "v3", "v4")]
    return rows.select("proc", "sfc", F.length("data").alias("size")).join(cells, "sfc").groupBy("proc").agg(F.count("*").alias("trees"), F.sum("size").alias("bytes"), *sums)


for _n, _p in _RESTARTS.items():
    query(
        f"restart_read_{_n}", "proc int, trees bigint, bytes bigint, cells bigint, refined bigint, v1 bigint, v2 bigint, v3 bigint, v4 bigint", lambda s, p=_p: _restart_read(s, p),
        f"""select p.proc, count(*) as trees, sum(t.bytes) as bytes, sum(c.cells) as cells, sum(c.refined) as refined, sum(c.v1) as v1, sum(c.v2) as v2, sum(c.v3) as v3, sum(c.v4) as v4
        from procs_re_{_n} p join trees_lineitem t on t.sfc >= p.sfc_lo and t.sfc < p.sfc_hi
        join (select sfc, count(*) as cells, sum(refined) as refined, sum(v1) as v1, sum(v2) as v2, sum(v3) as v3, sum(v4) as v4 from cells_lineitem group by sfc) c on c.sfc = t.sfc group by p.proc""", f"procs_re_{_n}", "trees_lineitem",
    )


# -- look-up and extraction
def _stored(s: Setting, table: str = "lineitem") -> tuple[DataFrame, DataFrame]:
    """Cells of the stored snapshot, in which file_id is a partition, and its first level."""
    cells, first, _ = store.open_columnar(s.spark, s.columnar(table))
    return cells, first


sql.cte("stored", "select c.*, f.file_id from cells_lineitem c join first_object f on c.sfc >= f.sfc_lo and c.sfc < f.sfc_hi", "cells_lineitem", "first_object")
STORED = "file_id int, sfc bigint, level int, path bigint, n bigint, v2 bigint"
_KEYS = [0, 63, 64, 300, 511, 512, 9999]


def _keys(s: Setting) -> DataFrame:
    return s.spark.createDataFrame([(k,) for k in [*_KEYS, -1]], "sfc long")


_KEYSQL = "select unnest([" + ", ".join(map(str, [*_KEYS, -1])) + "]) as sfc"
for _n, _f in (("find_file", lookup.find_file), ("find_file_merged", lookup.find_file_merged)):
    query(_n, "sfc bigint, file_id int", lambda s, f=_f: f(_keys(s), s.mapping()[1]), f"select k.sfc, f.file_id from ({_KEYSQL}) k join first_object f on k.sfc >= f.sfc_lo and k.sfc < f.sfc_hi", "first_object")
query("get_tree", STORED, lambda s: lookup.get_tree(*_stored(s), 137), "select * from stored where sfc = 137", "stored")
query("get_trees", STORED, lambda s: lookup.get_trees(*_stored(s), _keys(s)), f"select * from stored where sfc in ({_KEYSQL})", "stored")
query("get_range", STORED, lambda s: lookup.get_range(*_stored(s), 100, 200), "select * from stored where sfc >= 100 and sfc < 200", "stored")


def _box_sql(box: tuple[int, ...]) -> str:
    return " and ".join(f"i{a} >> level::int >= {box[k]} and i{a} >> level::int < {box[k + 3]}" for k, a in enumerate("xyz"))


_BOXSQL = _box_sql(BOX)
query("get_box", STORED, lambda s: lookup.get_box(*_stored(s), BOX, BITS), f"select * from stored where {_BOXSQL}", "stored")
query("get_box_coarse_cover", STORED, lambda s: lookup.get_box(*_stored(s), BOX, BITS, max_ranges=3), f"select * from stored where {_BOXSQL}", "stored")
query("get_box_level", "file_id int, sfc bigint, level int, path bigint, v2 bigint", lambda s: lookup.get_box(*_stored(s), BOX, BITS, max_level=1, variables=["v2"]), f"select * from stored where level <= 1 and {_BOXSQL}", "stored")
query("scan_extract", STORED, lambda s: baselines.scan_extract(_stored(s)[0], BOX), f"select * from stored where {_BOXSQL}", "stored")
# Boxes of 1/64 of the volume, and the same on events.
SIXTY_FOURTH = (4, 2, 6, 6, 4, 8)
sql.cte("stored_events", "select c.*, f.file_id from cells_events c join first_object f on c.sfc >= f.sfc_lo and c.sfc < f.sfc_hi", "cells_events", "first_object")
for _n, _t, _b in (("get_box_64th", "lineitem", SIXTY_FOURTH), ("get_box_events", "events", BOX), ("get_box_64th_events", "events", SIXTY_FOURTH)):
    query(_n, STORED, lambda s, t=_t, b=_b: lookup.get_box(*_stored(s, t), b, BITS), f"select * from {'stored' if _t == 'lineitem' else 'stored_events'} where {_box_sql(_b)}", "stored" if _t == "lineitem" else "stored_events")
query("project_variables", "sfc bigint, level int, path bigint, v3 bigint", lambda s: layout.project(_stored(s)[0], ["v3"]), "select * from cells_lineitem", "cells_lineitem")
query("box_cover", "lo bigint, hi bigint", lambda s: s.spark.createDataFrame(lookup.box_cover(BOX, BITS), "lo long, hi long"), f"select min(sfc) as lo, max(sfc) + 1 as hi from (select sfc, sfc - row_number() over (order by sfc) as run from curve where x >= {BOX[0]} and x < {BOX[3]} and y >= {BOX[1]} and y < {BOX[4]} and z >= {BOX[2]} and z < {BOX[5]}) group by run", "curve")


def _box_rows(s: Setting) -> DataFrame:
    ranges = s.spark.createDataFrame(lookup.box_cover(BOX, BITS), "lo long, hi long")
    return s.second("lineitem").join(F.broadcast(ranges), (F.col("sfc") >= F.col("lo")) & (F.col("sfc") < F.col("hi")))


sql.cte("boxed", f'select s.* from second_lineitem s join curve c on s.sfc = c.sfc where c.x >= {BOX[0]} and c.x < {BOX[3]} and c.y >= {BOX[1]} and c.y < {BOX[4]} and c.z >= {BOX[2]} and c.z < {BOX[5]}', "second_lineitem", "curve")
_MERGED = 'select file_id, min("offset") as "offset", max("offset" + bytes) - min("offset") as bytes, count(*) as trees, max("offset" + bytes) - min("offset") - sum(bytes) as gap_bytes from (select *, sum(fresh) over (partition by file_id order by "offset") as run from (select *, case when "offset" - lag("offset" + bytes) over (partition by file_id order by "offset") <= {gap} then 0 else 1 end as fresh from boxed)) group by file_id, run'
sql.cte("extents", _MERGED.format(gap=0), "boxed")
EXTENT = "file_id int, offset bigint, bytes bigint, trees bigint, gap_bytes bigint"
query("merge_extents", EXTENT, lambda s: lookup.merge_extents(_box_rows(s)), "select * from extents", "extents")
query("merge_extents_gap", EXTENT, lambda s: lookup.merge_extents(_box_rows(s), 20000), _MERGED.format(gap=20000), "boxed")
query("extract_cost", "files bigint, reads bigint, entries bigint, bytes bigint, per_million bigint", lambda s: measures.extract_cost(lookup.merge_extents(_box_rows(s)), s.trees("lineitem").agg(F.sum("bytes").alias("total"))), "select count(distinct file_id) as files, count(*) as reads, sum(trees) as entries, sum(bytes) as bytes, sum(bytes) * 1000000 // (select sum(bytes) from trees_lineitem) as per_million from extents", "extents", "trees_lineitem")

# -- traces and the buffer
TRACE = "proc int, seq bigint, op varchar, file_id int, offset bigint, length bigint"
query("trace_requests", TRACE, lambda s: s.trace("lineitem"), "select * from trace_lineitem", "trace_lineitem")
query("trace_requests_node", TRACE, lambda s: s.trace("lineitem", "node"), "select * from trace_lineitem_node", "trace_lineitem_node")
_CLASS = " + ".join(f"(length >= {10**c})::int" for c in range(1, 13))
HIST = "op varchar, class int, n bigint, bytes bigint"
query("trace_histogram", HIST, lambda s: measures.size_histogram(s.trace()), f"select op, {_CLASS} as class, count(*) as n, sum(length) as bytes from trace_lineitem where length > 0 group by 1, 2", "trace_lineitem")
query("trace_small_share", "n bigint, small bigint, per_million bigint, largest bigint", lambda s: measures.small_share(s.trace()), "select count(*) as n, count(*) filter (length <= 100) as small, count(*) filter (length <= 100) * 1000000 // count(*) as per_million, max(length) as largest from trace_lineitem", "trace_lineitem")


def _split_sql(trace: str, b: int) -> str:
    return f'select proc, file_id, op, run, j as op_no, start + j * {b} as "offset", least({b}, total - j * {b}) as length from (select *, unnest(range(((total + {b - 1}) // {b})::bigint)) as j from whole_{trace})'


sql.cte("behind", _split_sql("trace_lineitem", LARGE), "whole_trace_lineitem")
for _b, _n in ((256, "write_behind_ops_256"), (SMALL, "write_behind_ops_4k"), (LARGE, "write_behind_ops")):
    query(_n, OPS, lambda s, b=_b: coalesce.write_behind(s.trace("lineitem"), b), _split_sql("trace_lineitem", _b), "whole_trace_lineitem")
query("write_behind_events", OPS, lambda s: coalesce.write_behind(s.trace("events"), SMALL), _split_sql("trace_events", SMALL), "whole_trace_events")
query("buffered_histogram", HIST, lambda s: measures.size_histogram(coalesce.write_behind(s.trace(), LARGE)), f"select op, {_CLASS} as class, count(*) as n, sum(length) as bytes from behind where length > 0 group by 1, 2", "behind")
# One file for all processes.
sql.cte("behind_single", _split_sql("trace_single", LARGE), "whole_trace_single")
query("trace_histogram_single", HIST, lambda s: measures.size_histogram(s.trace(files=1)), f"select op, {_CLASS} as class, count(*) as n, sum(length) as bytes from trace_single where length > 0 group by 1, 2", "trace_single")
query("trace_small_share_single", "n bigint, small bigint, per_million bigint, largest bigint", lambda s: measures.small_share(s.trace(files=1)), "select count(*) as n, count(*) filter (length <= 100) as small, count(*) filter (length <= 100) * 1000000 // count(*) as per_million, max(length) as largest from trace_single", "trace_single")
query("buffered_histogram_single", HIST, lambda s: measures.size_histogram(coalesce.write_behind(s.trace(files=1), LARGE)), f"select op, {_CLASS} as class, count(*) as n, sum(length) as bytes from behind_single where length > 0 group by 1, 2", "behind_single")
_W = 1000
sql.cte("steps", "select *, row_number() over (partition by proc, file_id, run order by seq) as i, count(*) over (partition by proc, file_id, run) as cnt from runs_trace_events_node", "runs_trace_events_node")
query(
    "write_behind_whole", OPS, lambda s: coalesce.write_behind(s.trace("events", "node"), _W, split=False),
    f"""select proc, file_id, op, run, row_number() over (partition by proc, file_id, run order by i, k) - 1 as op_no, a as "offset", b as length from (
      select proc, file_id, op, run, i, unnest(range(len(o))) as k, unnest(list_transform(o, lambda x: x[1])) as a, unnest(list_transform(o, lambda x: x[2])) as b from (
        with recursive w as (
          select proc, file_id, op, run, 0::bigint as i, 0::bigint as fill, 0::bigint as start, [[0::bigint, 0::bigint]][1:0] as o from (select distinct proc, file_id, op, run from steps)
          union all
          select proc, file_id, op, run, i, case when length >= {_W} then 0 when kept + length = {_W} then 0 else kept + length end, case when kept = 0 then "offset" else start end,
            list_concat(case when fill > 0 and kept = 0 then [[start, fill]] else [[0::bigint, 0::bigint]][1:0] end, case when length >= {_W} then [["offset"::bigint, length::bigint]] when kept + length = {_W} then [[case when kept = 0 then "offset" else start end, {_W}::bigint]] else [[0::bigint, 0::bigint]][1:0] end)
          from (select s.proc, s.file_id, s.op, s.run, s.i, s."offset"::bigint as "offset", s.length::bigint as length, w.fill, w.start, case when w.fill > 0 and w.fill + s.length > {_W} then 0 else w.fill end as kept from w join steps s on s.proc = w.proc and s.file_id = w.file_id and s.run = w.run and s.i = w.i + 1)
        ) select proc, file_id, op, run, i, o from w
        union all select w.proc, w.file_id, w.op, w.run, w.i + 1, [[w.start, w.fill]] from w join steps s on s.proc = w.proc and s.file_id = w.file_id and s.run = w.run and s.i = w.i where s.i = s.cnt and w.fill > 0))""", "steps",
)


def _reads(s: Setting) -> DataFrame:
    return s.trace("lineitem").withColumn("op", F.lit("read"))


_CLIPPED = 'select l.proc, l.file_id, {op} as op, l.run, l.op_no, l."offset", least({b}, e.stop - l."offset") as length from ({loads}) l join (select file_id, max("offset" + length) as stop from {t} group by 1) e on l.file_id = e.file_id'
_ALIGNED = 'select proc, file_id, op, run, k - start // {b} as op_no, k * {b} as "offset" from (select *, unnest(range((start // {b})::bigint, ((stop - 1) // {b} + 1)::bigint)) as k from whole_{t})'
query("read_ahead_loads", OPS, lambda s: coalesce.read_ahead(_reads(s), LARGE), _CLIPPED.format(op="'read'", b=LARGE, loads=_split_sql("trace_lineitem", LARGE), t="trace_lineitem"), "whole_trace_lineitem")
query("read_ahead_aligned", OPS, lambda s: coalesce.read_ahead(_reads(s), LARGE, "aligned"), _CLIPPED.format(op="'read'", b=LARGE, loads=_ALIGNED.format(b=LARGE, t="trace_lineitem"), t="trace_lineitem"), "whole_trace_lineitem")
query("read_ahead_turns", OPS, lambda s: coalesce.read_ahead(s.turns(), SMALL), _CLIPPED.format(op="l.op", b=SMALL, loads=_split_sql("turns", SMALL), t="turns"), "whole_turns")
query("read_ahead_any_turns", "proc int, file_id int, op varchar, seq bigint, loads bigint, loaded bigint, hit boolean", lambda s: coalesce.read_ahead_any(s.turns().withColumn("offset", F.expr("offset * 7919 % 100000")), SMALL))
sql.cte("charged", f"""select *, (sent + length + {SMALL - 1}) // {SMALL} - (sent + {SMALL - 1}) // {SMALL} as loads from (
      select *, coalesce(sum(length) over (partition by proc, file_id, run order by seq rows between unbounded preceding and 1 preceding), 0) as sent from runs_turns)""", "runs_turns")
query(
    "readahead_stats", "wanted bigint, loaded bigint, loads bigint, requests bigint, amplification_milli bigint, hit_milli bigint", lambda s: measures.readahead_stats(s.turns(), SMALL),
    "select wanted, loaded, loads, requests, loaded * 1000 // wanted as amplification_milli, hits * 1000 // requests as hit_milli from (select count(*) as requests, sum(length) as wanted, count(*) filter (loads = 0) as hits from charged), (select count(*) as loads, sum(length) as loaded from (" + _CLIPPED.format(op="l.op", b=SMALL, loads=_split_sql("turns", SMALL), t="turns") + "))", "whole_turns", "charged",
)
query("request_loads_turns", "proc int, seq bigint, loads bigint", lambda s: coalesce.request_loads(s.turns(), SMALL), "select * from charged", "charged")
query("op_reduction", "before bigint, after bigint, factor bigint", lambda s: coalesce.predicted(s.trees("lineitem"), s.second("lineitem"), [LARGE]).selectExpr("requests as before", "operations as after", "requests div operations as factor"), "select b as before, a as after, b // a as factor from (select count(*) as b from trace_lineitem where length > 0), (select count(*) as a from behind)", "behind", "trace_lineitem")
query("op_reduction_trace", "before bigint, after bigint, factor bigint", lambda s: measures.op_reduction(s.trace(), coalesce.write_behind(s.trace(), LARGE)), "select b as before, a as after, b // a as factor from (select count(*) as b from trace_lineitem), (select count(*) as a from behind)", "behind", "trace_lineitem")


def _overlap_sql(t: str) -> str:
    """Requests that another process's earlier one reaches into; the largest end of all others is kept for each of the 16 processes."""
    others = ", ".join(f"max(case when proc <> {p} then \"offset\" + length end) over w as m{p}" for p in range(PROCS))
    pick = "case proc " + " ".join(f"when {p} then m{p}" for p in range(PROCS)) + " end"
    return f'select file_id, count(*) filter ("offset" < {pick}) as overlaps from (select *, {others} from {t} where length > 0 window w as (partition by file_id order by "offset", proc, seq rows between unbounded preceding and 1 preceding)) group by file_id'


def _diagnose_sql(t: str) -> str:
    return f"""select unnest(['requests', 'contiguous_per_mille', 'small_per_mille', 'overlaps', 'interleaved', 'advice']) as metric, unnest([r, c, m, o, i, (c >= 900 and o = 0 and m >= 500)::bigint]) as value from (
      select count(*)::bigint as r, (count(*) filter (p = "offset") * 1000 // greatest(1, count(p)))::bigint as c, (count(*) filter (length <= 100) * 1000 // count(*))::bigint as m, count(*) filter (q <> proc)::bigint as i from (
        select *, lag("offset" + length) over (partition by proc, file_id, op order by seq) as p, lag(proc) over (partition by file_id order by "offset", proc, seq) as q from {t})), (select sum(x."overlaps")::bigint as o from ({_overlap_sql(t)}) x)"""


# A log whose processes do overlap: each access begins at its value.
sql.cte("crowded", 'select proc, seq, op, file_id, (length - 1) * 64 as "offset", length from log', "log")


def _crowded(s: Setting) -> DataFrame:
    return s.access_log.withColumn("offset", (F.col("length") - 1) * 64)


for _n, _f, _t in (("", lambda s: s.trace(), "trace_lineitem"), ("_single", lambda s: s.trace(files=1), "trace_single"), ("_log", _crowded, "crowded")):
    query(f"diagnose{_n}", "metric varchar, value bigint", lambda s, f=_f: coalesce.diagnose(f(s), block=1 << 16), _diagnose_sql(_t), _t)
query("direct_ops", "proc int, file_id int, op varchar, op_no bigint, offset bigint, length bigint", lambda s: baselines.direct(s.trace("events")), "select *, seq as op_no from trace_events where length > 0", "trace_events")

def _box_updates(s: Setting) -> DataFrame:
    """The trees of a box, read and written back in place: what lies between them in the files are holes."""
    return _box_rows(s).select("proc", F.explode(F.array(F.lit("read"), F.lit("write"))).alias("op"), "file_id", "offset", F.col("bytes").alias("length"))


def _sieved_sql(requests: str) -> str:
    part = f"""select r.*, e.lo, e.hi, unnest(range((r."offset" - e.lo) // {SMALL}, (r."offset" + r.length - 1 - e.lo) // {SMALL} + 1)) as k from ({requests}) r
      join (select proc, file_id, op, min("offset")::bigint as lo, max("offset" + length)::bigint as hi from ({requests}) group by all) e using (proc, file_id, op)"""
    chunk = f"""select proc, file_id, op, k, least({SMALL}, hi - lo - k * {SMALL}) as size, sum(least("offset" + length, lo + (k + 1) * {SMALL}) - greatest("offset", lo + k * {SMALL})) as wanted from ({part}) group by all"""
    moved = f"select *, case when op = 'write' and wanted < size then 2 else 1 end as times from ({chunk})"
    return f"select proc, file_id, op, count(*) as chunks, sum(times) as operations, sum(times * size) as transferred, sum(times * size - wanted) as extra from ({moved}) group by all"


SIEVED = "proc int, file_id int, op varchar, chunks bigint, operations bigint, transferred bigint, extra bigint"
query("data_sieving", SIEVED, lambda s: baselines.data_sieving(s.trace("events"), SMALL), _sieved_sql('select proc, file_id, op, "offset"::bigint as "offset", length::bigint as length from trace_events where length > 0'), "trace_events")
query("data_sieving_box", SIEVED, lambda s: baselines.data_sieving(_box_updates(s), SMALL), _sieved_sql("""select proc, file_id, unnest(['read', 'write']) as op, "offset"::bigint as "offset", bytes::bigint as length from boxed"""), "boxed")
query(
    "two_phase", "file_id int, op varchar, domain int, operations bigint, covered bigint, exchanged bigint", lambda s: baselines.two_phase(s.trace("events", files=1), 3, SMALL, PROCS),
    f"""select file_id, op, d as domain, (sum(b - a) + {SMALL - 1}) // {SMALL} as operations, sum(b - a) as covered, sum(case when proc <> d * {PROCS} // 3 then b - a else 0 end) as exchanged from (
      select file_id, op, proc, d, greatest("offset", lo + d * size) as a, least("offset" + length, lo + (d + 1) * size) as b from (
        select *, unnest(range((("offset" - lo) // size)::bigint, (("offset" + length - 1 - lo) // size + 1)::bigint)) as d from (
          select *, (max("offset" + length) over o - min("offset") over o + 2) // 3 as size, min("offset") over o as lo from trace_one where length > 0 window o as (partition by file_id, op)))) group by file_id, op, d""",
    sql.trace("one", "events", sql.second("one", "events", "single").removeprefix("second_"), 9),
)

# -- containers and blocks
_FULL = "select sfc, bytes, 36 + 4 * d + 264 * (((1 << (3 * d)::int) - 1) // 7) as full_bytes from (select *, {d} as d from trees_{t})"
for _t in ("lineitem", "events"):
    query(f"dense_container_{_t}", "sfc bigint, bytes bigint, full_bytes bigint", lambda s, t=_t: baselines.dense_container(s.trees(t), LEVELS), _FULL.format(d=f"{LEVELS}::bigint", t=_t), f"trees_{_t}")
    query(f"hole_ratio_{_t}", "packed bigint, full bigint, ratio_milli bigint", lambda s, t=_t: measures.hole_ratio(baselines.dense_container(s.trees(t), LEVELS)), f"select packed, f as full, f * 1000 // packed as ratio_milli from (select sum(bytes) as packed, sum(full_bytes) as f from ({_FULL.format(d=f'{LEVELS}::bigint', t=_t)}))", f"trees_{_t}")
for _t in ("lineitem", "events"):
    query(
        f"container_depths_{_t}", "depth int, packed bigint, full_bytes bigint, ratio_milli bigint",
        lambda s, t=_t: functools.reduce(DataFrame.unionByName, [measures.hole_ratio(baselines.dense_container(s.trees(t), d)).withColumn("depth", F.lit(d)).withColumnRenamed("full", "full_bytes") for d in range(1, 7)]),
        f"select d as depth, p as packed, f as full_bytes, f * 1000 // p as ratio_milli from (select d, sum(bytes) as p, sum(36 + 4 * d + 264 * (((1::bigint << (3 * d)::int) - 1) // 7)) as f from trees_{_t}, range(1, 7) r(d) group by d)", f"trees_{_t}",
    )
query("dense_container_own", "sfc bigint, bytes bigint, full_bytes bigint", lambda s: baselines.dense_container(s.trees("events"), LEVELS, depth="own"), _FULL.format(d="depth::bigint", t="events"), "trees_events")
query("block_cells", "level int, flagged bigint, blocks bigint, covered bigint", lambda s: baselines.block_cells(s.cells("events")), "select level, sum(n) as flagged, count(*) as blocks, count(*) * 8 as covered from (select level, ix // 2, iy // 2, iz // 2, count(*) as n from cells_events where refined = 1 group by all) group by level", "cells_events")

# -- series and patterns
_HOUR, _DAY = 3600, 86400
_BUCKET = "date_diff('microsecond', (select min(ts) from log), ts) // {us}"


def _series_sql(seconds: int, keys: str = "") -> str:
    return f"select {keys}{_BUCKET.format(us=seconds * 1_000_000)} as bucket, op, count(*) as n, sum(length) as bytes, sum(length) // count(*) as mean_size, sum(length) // {seconds} as bytes_per_second from log group by all"


for _n, _w in (("20s", 20), ("hour", _HOUR), ("day", _DAY)):
    query(f"iops_events_{_n}", "bucket bigint, op varchar, n bigint", lambda s, w=_w: measures.iops(s.access_log, w), _series_sql(_w), "log")
query("iops_process_events", "proc int, bucket bigint, op varchar, n bigint", lambda s: measures.iops(s.access_log, _DAY, "process"), _series_sql(_DAY, "proc, "), "log")
query("size_series_events", "bucket bigint, op varchar, n bigint, mean_size bigint", lambda s: measures.series(s.access_log, _HOUR), _series_sql(_HOUR), "log")
query("throughput_events", "bucket bigint, op varchar, bytes bigint, bytes_per_second bigint", lambda s: measures.series(s.access_log, _HOUR), _series_sql(_HOUR), "log")
query("throughput_events_epoch", "bucket bigint, op varchar, bytes bigint", lambda s: measures.series(s.access_log, _HOUR, align="epoch"), f"select floor(epoch(ts))::bigint // {_HOUR} as bucket, op, sum(length) as bytes from log group by all", "log")
query("throughput_events_filled", "bucket bigint, op varchar, n bigint, bytes bigint", lambda s: measures.series(s.access_log, 60, zero_fill=True), f"select b as bucket, k.op, coalesce(n, 0) as n, coalesce(bytes, 0) as bytes from (select unnest(range(min(bucket), max(bucket) + 1)) as b from ({_series_sql(60)})), (select distinct op from log) k left join ({_series_sql(60)}) x on x.bucket = b and x.op = k.op", "log")
query("mean_iops_events", "op varchar, n bigint, buckets bigint, mean_milli bigint", lambda s: measures.mean_iops(s.access_log, _HOUR), f"select op, count(*) as n, any_value(t) as buckets, count(*) * 1000 // any_value(t) as mean_milli from log, (select max({_BUCKET.format(us=_HOUR * 1_000_000)}) + 1 as t from log) group by op", "log")
query("offset_series_events", "proc int, file_id int, seq bigint, offset bigint, rises int", lambda s: measures.offset_series(s.placed_log()), 'select *, coalesce(("offset" >= lag("offset") over (partition by proc, file_id order by seq))::int, 1) as rises from placed_log', "placed_log")
query("monotone_offsets", "proc int, falls bigint", lambda s: measures.monotone(s.trace()), 'select proc, count(*) filter ("offset" < p) as falls from (select *, lag("offset") over (partition by proc, file_id order by seq) as p from trace_lineitem) group by proc', "trace_lineitem")
for _n, _f, _t in (("trace", lambda s: s.trace(), "trace_lineitem"), ("single", lambda s: s.trace(files=1), "trace_single"), ("log", _crowded, "crowded")):
    query(f"overlaps_{_n}", "file_id int, overlaps bigint", lambda s, f=_f: measures.overlaps(f(s), 1 << 16), _overlap_sql(_t), _t)
    query(f"interleave_{_n}", "file_id int, pairs bigint, foreign_pairs bigint", lambda s, f=_f: measures.interleave(f(s), 1 << 16).withColumnRenamed("foreign", "foreign_pairs"), f'select file_id, count(q) as pairs, count(*) filter (q <> proc) as foreign_pairs from (select *, lag(proc) over (partition by file_id order by "offset", proc, seq) as q from {_t}) group by file_id', _t)
query("contiguity_trace", "op varchar, pairs bigint, contiguous bigint", lambda s: measures.contiguity(s.trace()), 'select op, count(p) as pairs, count(*) filter (p = "offset") as contiguous from (select *, lag("offset" + length) over (partition by proc, file_id, op order by seq) as p from trace_lineitem) group by op', "trace_lineitem")
_LOG = "length(proc::varchar) + length(op) + length(file_id::varchar) + length(\"offset\"::bigint::varchar) + length(length::bigint::varchar) + 5"
query("trace_volume", "kind varchar, lines bigint, bytes bigint", lambda s: measures.trace_bytes(s.trace()).withColumn("kind", F.lit("direct")).unionByName(measures.trace_bytes(coalesce.write_behind(s.trace(), LARGE)).withColumn("kind", F.lit("buffered"))), f"select 'direct' as kind, count(*) as lines, sum({_LOG}) as bytes from trace_lineitem union all select 'buffered', count(*), sum({_LOG}) from behind", "trace_lineitem", "behind")

# -- balance, targets, sweeps
BALANCE = "strategy varchar, file_id int, trees bigint, bytes bigint, procs bigint"


def _balance(s: Setting) -> DataFrame:
    out = None
    for k in ("object", "process"):
        _, _, groups = s.mapping(k, PROCS, 5)
        one = measures.balance(mapping.second_level(s.trees("lineitem"), groups), groups).withColumn("strategy", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


for _s in ("object", "process"):
    sql.first_level(f"five_{_s}", "n", PROCS, 5, _s)
    sql.second(f"five_{_s}", "lineitem", f"five_{_s}")
query("balance_object_vs_process", BALANCE, _balance, " union all ".join(f"select '{k}' as strategy, g.file_id, any_value(s.trees) as trees, any_value(s.bytes) as bytes, count(distinct g.proc) as procs from groups_five_{k} g join (select file_id, count(*) as trees, sum(bytes) as bytes from second_five_{k} group by 1) s on g.file_id = s.file_id group by g.file_id" for k in ("object", "process")), "second_five_object", "second_five_process", "groups_five_object", "groups_five_process")
query("balance_spread", "strategy varchar, least_bytes bigint, most_bytes bigint, excess_milli bigint", lambda s: measures.spread(_balance(s).where("strategy = 'object'")).withColumn("strategy", F.lit("object")).unionByName(measures.spread(_balance(s).where("strategy = 'process'")).withColumn("strategy", F.lit("process"))), " union all ".join(f"select '{k}' as strategy, min(b) as least_bytes, max(b) as most_bytes, max(b) * count(*) * 1000 // sum(b) as excess_milli from (select sum(bytes) as b from second_five_{k} group by file_id)" for k in ("object", "process")), "second_five_object", "second_five_process")
query("index_overhead", "entries bigint, index_bytes bigint, data_bytes bigint, per_million bigint", lambda s: measures.index_overhead(s.second("lineitem"), FILES), f"select e as entries, e * 16 + {FILES * 40} as index_bytes, d as data_bytes, (e * 16 + {FILES * 40}) * 1000000 // d as per_million from (select count(*) as e, sum(bytes) as d from second_lineitem)", "second_lineitem")
LOAD = "target int, ops bigint, bytes bigint"
query("target_load_vertical", LOAD, lambda s: measures.target_load(coalesce.write_behind(s.trace(), LARGE), "vertical", 6), "select file_id % 6 as target, count(*) as ops, sum(length) as bytes from behind group by 1", "behind")
query("target_load_horizontal", LOAD, lambda s: measures.target_load(coalesce.write_behind(s.trace(), LARGE), "horizontal", 6, 4, 16384), "select t as target, count(*) as ops, sum(b) as bytes from (select proc, file_id, run, op_no, (file_id + u % 4) % 6 as t, sum(least(\"offset\" + length, (u + 1) * 16384) - greatest(\"offset\", u * 16384)) as b from (select *, unnest(range((\"offset\" // 16384)::bigint, ((\"offset\" + length - 1) // 16384 + 1)::bigint)) as u from behind) group by 1, 2, 3, 4, 5) group by t", "behind")
SWEEP = "strategy varchar, procs int, files int, total bigint, chain bigint, fan bigint"


def _sweep_sql(ns: list[int], ms: list[int]) -> str:
    g = f"select n, m from unnest({ns}) a(n), unnest({ms}) b(m)"
    lo = lambda x: f"(({x}) * n + m - 1) // m * {TREES} // n"
    files = f"""select 'object' as strategy, n, m, f, f * {TREES} // m as flo, (f + 1) * {TREES} // m as fhi from (select *, unnest(range(m)) as f from ({g}))
      union all select 'process', n, m, f, {lo('f')}, {lo('f + 1')} from (select *, unnest(range(m)) as f from ({g}) where n >= m)
      union all select 'process', n, m, f, a + j * (b - a) // k, a + (j + 1) * (b - a) // k from (
        select *, p * {TREES} // n as a, (p + 1) * {TREES} // n as b, row_number() over (partition by n, m, p order by f) - 1 as j, count(*) over (partition by n, m, p) as k from (
          select *, f * n // m as p from (select *, unnest(range(m)) as f from ({g}) where n < m)))"""
    groups = f"select x.strategy, x.n, x.m, x.f, y.p from ({files}) x join (select *, p * {TREES} // n as plo, (p + 1) * {TREES} // n as phi from (select *, unnest(range(n)) as p from ({g}))) y on x.n = y.n and x.m = y.m and flo < phi and plo < fhi and flo < fhi and plo < phi"
    return f"select a.strategy, a.n as procs, a.m as files, total, chain, fan from (select strategy, n, m, sum(c - 1) as total, max(c) as chain from (select strategy, n, m, f, count(*) as c from ({groups}) group by all) group by all) a join (select strategy, n, m, max(c) as fan from (select strategy, n, m, p, count(*) as c from ({groups}) group by all) group by all) b using (strategy, n, m)"


_SWEEPS = {"sweep_files": ([64, 256], [1 << i for i in range(9)]), "sweep_processes": ([4, 8, 16, 32, 64, 128, 256], [4, 16, 32])}
for _n, (_ns, _ms) in _SWEEPS.items():
    query(_n, SWEEP, lambda s, a=_ns, b=_ms: workloads.sweep(s.spark, TREES, a, b), _sweep_sql(_ns, _ms))
query("creation_cost", "strategy varchar, procs int, files int, cost bigint", lambda s: workloads.sweep(s.spark, TREES, [64, 256], [1, 8, 64, 256]).withColumn("cost", costmodel.creation(F.col("files"), F.col("chain"), F.col("fan"))), f"select strategy, procs, files, files + chain + fan as cost from ({_sweep_sql([64, 256], [1, 8, 64, 256])})")


RATIOS = ((16, 1), (16, 16), (64, 16))
BUFFERS = [64 * 8**i for i in range(9)]


def _buffers(s: Setting) -> DataFrame:
    """Operations, bytes, usable targets and modelled rate by N:M ratio, buffer size and placement: from the sums of (process, file), without a trace."""
    out = None
    for procs, files in RATIOS:
        one = coalesce.predicted(s.trees("lineitem"), s.second("lineitem", "object", procs, files), BUFFERS).select(F.lit(procs).alias("procs"), F.lit(files).alias("files"), "buffer", "operations", "bytes")
        out = one if out is None else out.unionByName(one)
    out = out.withColumn("placement", F.explode(F.array(F.lit("vertical"), F.lit("horizontal"))))
    wide = F.when((F.col("placement") == "horizontal") & (F.col("buffer") >= 4096), costmodel.targets(F.col("files"), 16, 16)).otherwise(costmodel.targets(F.col("files"), 1, 16))
    return out.withColumn("targets", wide).withColumn("rate", costmodel.buffer_rate(F.col("buffer"), F.col("files"), F.col("placement")))


sql.procs("64", 64)
sql.first_level("s16_16", "n", 16, 16, "object")
sql.first_level("s64_16", "64", 64, 16, "object")
for _n in ("s16_16", "s64_16"):
    sql.second(_n, "lineitem", _n)
_BUF = " union all ".join(f"select {p} as procs, {f} as files, 64 * (1::bigint << (3 * i)::int) as buffer, sum((total + 64 * (1::bigint << (3 * i)::int) - 1) // (64 * (1::bigint << (3 * i)::int))) as operations, sum(total) as bytes from (select file_id, proc, sum(bytes) as total from second_{k} group by 1, 2), range(9) t(i) group by i" for p, f, k in ((16, 1, "single"), (16, 16, "s16_16"), (64, 16, "s64_16")))
_BUF = f"""select *, case when buffer >= 1073741824 then r // 4 else r end as rate from (select *, targets * 1000 * least(buffer, 4194304) // (least(buffer, 4194304) + 65536) as r from (
  select *, case when placement = 'horizontal' and buffer >= 4096 then 16 else least(files, 16) end as targets from ({_BUF}), (select unnest(['vertical', 'horizontal']) as placement)))"""
query("sweep_buffer", "procs int, files int, placement varchar, buffer bigint, operations bigint, bytes bigint, targets int, rate bigint", _buffers, _BUF, "second_single", "second_s16_16", "second_s64_16")


def _placed_load(s: Setting) -> DataFrame:
    """Operations and bytes on each storage target, by ratio and placement, at one buffer: files of the dump on 16 targets."""
    out = None
    for procs, files in RATIOS:
        ops = coalesce.write_behind(layout.request_trace(s.trees("lineitem"), s.second("lineitem", "object", procs, files)), LARGE)
        for kind in ("vertical", "horizontal"):
            one = measures.target_load(ops, kind, 16, 16, 16384).select(F.lit(procs).alias("procs"), F.lit(files).alias("files"), F.lit(kind).alias("placement"), "target", "ops", "bytes")
            out = one if out is None else out.unionByName(one)
    return out


def _load_sql() -> str:
    parts = []
    for (p, f), k in zip(RATIOS, ("single", "s16_16", "s64_16"), strict=True):
        ops = f'select file_id, proc, a + j * {LARGE} as "offset", least({LARGE}, total - j * {LARGE}) as length, j from (select *, unnest(range(((total + {LARGE - 1}) // {LARGE})::bigint)) as j from (select file_id, proc, min("offset") as a, sum(bytes)::bigint as total from second_{k} group by 1, 2))'
        parts.append(f"select {p} as procs, {f} as files, 'vertical' as placement, file_id % 16 as target, count(*) as ops, sum(length) as bytes from ({ops}) group by file_id % 16")
        parts.append(f"""select {p}, {f}, 'horizontal', t, count(*), sum(b) from (select file_id, proc, j, (file_id + u % 16) % 16 as t, sum(least("offset" + length, (u + 1) * 16384) - greatest("offset", u * 16384)) as b from (
          select *, unnest(range(("offset" // 16384)::bigint, (("offset" + length - 1) // 16384 + 1)::bigint)) as u from ({ops})) group by 1, 2, 3, 4) group by t""")
    return " union all ".join(parts)


query("sweep_target_load", "procs int, files int, placement varchar, target int, ops bigint, bytes bigint", _placed_load, _load_sql(), "second_single", "second_s16_16", "second_s64_16")


def _modelled(s: Setting) -> DataFrame:
    grid = s.spark.createDataFrame([(n, m) for m in (16, 64, 128) for n in (16, 32, 64, 128, 256, 512, 1024)], "procs int, files int")
    return costmodel.sweep(grid)


def _rate_sql(best: str) -> str:
    return f"case when procs <= {best} then t * 1000 * procs // ({best}) else t * 1000 * 40 * t // (t * 40 + procs - {best}) end"


_GRID = "select n as procs, m as files, least(m, 30) as t from unnest([16, 64, 128]) a(m), unnest([16, 32, 64, 128, 256, 512, 1024]) b(n)"
query("cost_model_rates", "procs int, files int, targets int, rate bigint, read_rate bigint", _modelled, f"select procs, files, t as targets, {_rate_sql('files')} as rate, {_rate_sql('files * 8')} as read_rate from ({_GRID})")
for _n, _c, _b in (("best_processes", "rate", "files"), ("best_readers", "read_rate", "files * 8")):
    query(_n, f"files int, best_procs int, {_c} bigint", lambda s, c=_c: measures.peak(_modelled(s), "files", "procs", c), f"select files, procs as best_procs, {_c} from (select *, row_number() over (partition by files order by {_c} desc, procs) as k from (select procs, files, {_rate_sql(_b)} as {_c} from ({_GRID}))) where k = 1")
query("equal_trees_projection", "trees bigint, bytes bigint, requests bigint", lambda s: workloads.equal_trees(s.spark, 1 << 21).agg(F.count("*").alias("trees"), F.sum("bytes").alias("bytes"), F.sum(3 + F.col("nodes") * 9).alias("requests")), "select count(*) as trees, sum(10 * 8 + 4 + 2 * 4 + n * (8 * 10 * 8 + 8 * 4)) as bytes, sum(3 + n * (8 + 1)) as requests from (select 1 + 8 as n from range(2097152))")

# -- other objects
query("nation_region_mapping", "file_id int, proc int, n bigint", lambda s: s.table("customer").groupBy("c_nationkey").agg(F.count("*").alias("n")).join(F.broadcast(s.table("nation")), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("n_regionkey").alias("file_id"), F.col("n_nationkey").alias("proc"), "n"), "select n_regionkey as file_id, n_nationkey as proc, count(*) as n from customer join nation on c_nationkey = n_nationkey group by all")
PACKED = "file_id int, id bigint, offset bigint, bytes bigint"
for _n, _t, _k, _c in (("pack_documents", "documents", "doc_id", "text"), ("pack_pages", "pages", "page_id", "html")):
    query(_n, PACKED, lambda s, t=_t, k=_k, c=_c: workloads.packed_objects(s.table(t), k, F.octet_length(c), FILES), f'select f as file_id, id, coalesce(sum(bytes) over (partition by f order by id rows between unbounded preceding and 1 preceding), 0) as "offset", bytes from (select {_k} * {FILES} // (select max({_k}) + 1 from {_t}) as f, {_k} as id, strlen({_c}) as bytes from {_t})')
query("pack_conversations", PACKED, lambda s: workloads.packed_objects(s.table("conversations").groupBy("conv_id").agg(F.sum(F.octet_length("text")).alias("size")), "conv_id", F.col("size"), FILES), f'select f as file_id, id, coalesce(sum(bytes) over (partition by f order by id rows between unbounded preceding and 1 preceding), 0) as "offset", bytes from (select conv_id * {FILES} // (select max(conv_id) + 1 from conversations) as f, conv_id as id, sum(strlen(text)) as bytes from conversations group by 1, 2)')


def _steps(s: Setting) -> DataFrame:
    """Each day of events is a snapshot: its occupied (user, value) columns, and their bytes as unrefined trees."""
    events = s.table("events")
    rows = events.crossJoin(F.broadcast(events.agg((F.max("user_id") + 1).alias("users")))).select(F.to_date("ts").alias("step"), domain.fine(F.col("user_id"), 0, F.col("users"), BITS).alias("y"), domain.fine(domain.cents(F.col("value")), 0, 50000, BITS).alias("z"))
    return rows.groupBy("step", "y", "z").agg(F.count("*").alias("n")).groupBy("step").agg(F.count("*").alias("trees"), F.sum("n").alias("points"), (F.count("*") * 36).alias("bytes"))


query("snapshot_steps", "step date, trees bigint, points bigint, bytes bigint", _steps, f"select step, count(*) as trees, sum(n) as points, count(*) * 36 as bytes from (select ts::date as step, user_id * {1 << BITS} // (select max(user_id) + 1 from events) as y, greatest(0, least(round(value * 100)::bigint, 49999)) * {1 << BITS} // 50000 as z, count(*) as n from events group by all) group by step")
query("join_snapshots", "sfc bigint, n_lineitem bigint, n_orders bigint", lambda s: amr.root_cells(*s.points("lineitem")).select("sfc", F.col("n").alias("n_lineitem")).join(amr.root_cells(*s.points("orders")).select("sfc", F.col("n").alias("n_orders")), "sfc"), "select l.sfc, l.n as n_lineitem, o.n as n_orders from cells_lineitem l join cells_orders o on l.sfc = o.sfc where l.level = 0 and o.level = 0", "cells_lineitem", "cells_orders")
query("rollup_levels_files", "level int, file_id int, cells bigint, points bigint", lambda s: _stored(s)[0].rollup("level", "file_id").agg(F.count("*").alias("cells"), F.sum("n").alias("points")), "select level, file_id, count(*) as cells, sum(n) as points from stored group by rollup (level, file_id)", "stored")


def _wide(s: Setting) -> DataFrame:
    """Wide variables: 64 component means a root cell of the embedding volume; the number of vectors and the first mean, rounded."""
    pts = domain.embeddings_points(s.table("embeddings"), domain.Domain(2, 0, ()))
    each = pts.select("fx", "fy", "fz", F.posexplode("embedding").alias("k", "v"))
    return each.groupBy("fx", "fy", "fz", "k").agg(F.count("*").alias("n"), F.round(F.avg(F.col("v").cast("double")), 9).alias("mean"))


query("wide_cells_embeddings", "fx int, fy int, fz int, k int, n bigint, mean double", _wide)
