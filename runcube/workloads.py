"""The experiment workloads and the surrounding operators as queries, with SQL beside them.

The SQL knows nothing of segments: it codes categories by rank, expands what it
must and sorts by arithmetic.
"""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from runcube.functions import codec, sqlsurface
from runcube.functions.prefix import following, ranged
from runcube.model import Axis, Cube, Env
from runcube.operators import aggregate, algebra, baseline, index, search, transpose
from runcube.plans import chooser, cost, ledger, request, runs
from runcube.session import Scratch
from runcube.sources import colfile, tables
from runcube.sources.dictionary import axis_members, decoded, encode
from runcube.streaming import load as stream

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f
    return put


#: DuckDB: one row for each cell that is there, with its axes as x0.. in order.
ROWS = {
    "c_orders": """SELECT c_nationkey AS x0, c_mktsegment AS x1, o_orderpriority AS x2, o_orderstatus AS x3, year(o_orderdate) AS x4,
        count(*)::BIGINT AS cnt, sum(round(o_totalprice * 100)::BIGINT)::BIGINT AS cents FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL""",
    "c_line": """SELECT l_returnflag AS x0, l_linestatus AS x1, l_linenumber AS x2, year(l_shipdate) AS x3, round(l_discount * 100)::BIGINT AS x4,
        count(*)::BIGINT AS cnt, sum(l_quantity::BIGINT)::BIGINT AS qty, sum(round(l_extendedprice * 100)::BIGINT)::BIGINT AS cents FROM lineitem GROUP BY ALL""",
    "c_line_month": """SELECT l_returnflag AS x0, l_linestatus AS x1, l_linenumber AS x2, year(l_shipdate) * 12 + month(l_shipdate) AS x3, round(l_tax * 100)::BIGINT AS x4,
        count(*)::BIGINT AS cnt FROM lineitem GROUP BY ALL""",
    "c_line_supp": "SELECT l_suppkey AS x0, year(l_shipdate) AS x1, l_returnflag AS x2, l_linestatus AS x3, sum(l_quantity::BIGINT)::BIGINT AS qty FROM lineitem GROUP BY ALL",
    "c_events": "SELECT event_type AS x0, user_id AS x1, date_diff('day', DATE '1970-01-01', ts::DATE) AS x2, hour(ts) AS x3, count(*)::BIGINT AS cnt FROM events GROUP BY ALL",
    "c_part": "SELECT p_brand AS x0, p_type AS x1, p_size AS x2, count(*)::BIGINT AS cnt, min(round(p_retailprice * 100)::BIGINT)::BIGINT AS least, max(round(p_retailprice * 100)::BIGINT)::BIGINT AS most FROM part GROUP BY ALL",
    "c_supp": "SELECT n_regionkey AS x0, n_nationkey AS x1, s_suppkey AS x2, count(*)::BIGINT AS cnt FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY ALL",
    "c_events_h": "SELECT event_type AS x0, date_diff('day', DATE '1970-01-01', ts::DATE) AS x1, hour(ts) AS x2, count(*)::BIGINT AS cnt FROM events GROUP BY ALL",
    "c_labels": "SELECT lang AS x0, source AS x1, quality AS x2, toxic AS x3, count(*)::BIGINT AS cnt FROM labels JOIN documents USING (doc_id) GROUP BY ALL",
    "c_conv": "SELECT conv_id AS x0, turn AS x1, role AS x2, count(*)::BIGINT AS cnt FROM conversations GROUP BY ALL",
    "c_docs": "SELECT lang AS x0, source AS x1, least(n_chars // 1000, 4) AS x2, count(*)::BIGINT AS cnt FROM documents GROUP BY ALL",
}


def coded(name: str) -> str:
    """CTEs r (rows), z (codes), c (cardinalities) of a cube."""
    _, dims, _ = tables.shape(name)
    z = ", ".join((f"(x{i} - min(x{i}) OVER ())::BIGINT AS z{i}" if d.kind == "code" else f"(dense_rank() OVER (ORDER BY x{i}) - 1)::BIGINT AS z{i}") for i, d in enumerate(dims))
    c = ", ".join(f"max(z{i}) + 1 AS c{i}" for i in range(len(dims)))
    return f"r AS ({ROWS[name]}), z AS (SELECT *, {z} FROM r), c AS (SELECT {c} FROM z)"


def lp_sql(order: tuple[int, ...]) -> str:
    out = f"z{order[0]}"
    for i in order[1:]:
        out = f"({out}) * c{i} + z{i}"
    return f"({out})::BIGINT"


def cells_sql(name: str, measure: str, order: tuple[int, ...] | None = None, at: str = "lp") -> str:
    order = order or tuple(range(len(tables.shape(name)[1])))
    return f"WITH {coded(name)} SELECT {lp_sql(order)} AS {at}, {measure} AS v FROM z, c WHERE {measure} <> 0"


def positions_sql(name: str) -> str:
    """CTEs t (n, the number of cells) and w (every position) of a cube."""
    total = " * ".join(f"c{i}" for i in range(len(tables.shape(name)[1])))
    return f"t AS (WITH {coded(name)} SELECT {total} AS n FROM c), w AS (SELECT unnest(range(0, (SELECT n FROM t)::BIGINT)) AS lp)"


def header_sql(name: str, measure: str, order: tuple[int, ...] | None = None) -> str:
    order = order or tuple(range(len(tables.shape(name)[1])))
    total = " * ".join(f"c{i}" for i in order)
    return f"""WITH {coded(name)}, k AS (SELECT {lp_sql(order)} AS lp FROM z, c WHERE {measure} <> 0),
    g AS (SELECT lp, lp - row_number() OVER (ORDER BY lp) AS g FROM k),
    s AS (SELECT min(lp) AS a, max(lp) + 1 AS b FROM g GROUP BY g),
    p AS (SELECT a, b, sum(b - a) OVER (ORDER BY a) AS u, coalesce(lead(a) OVER (ORDER BY a), (SELECT {total} FROM c)) AS nxt, row_number() OVER (ORDER BY a) - 1 AS no, min(a) OVER () AS lead_gap FROM s)
    SELECT (no + CASE WHEN lead_gap > 0 THEN 1 ELSE 0 END)::BIGINT AS pair_no, u::BIGINT AS u_cum, (nxt - u)::BIGINT AS c_cum FROM p
    UNION ALL SELECT 0::BIGINT, 0::BIGINT, min(a)::BIGINT FROM s HAVING min(a) > 0"""


def runs_sql(name: str, measure: str, order: tuple[int, ...] | None = None) -> str:
    order = order or tuple(range(len(tables.shape(name)[1])))
    return f"""WITH {coded(name)}, k AS (SELECT {lp_sql(order)} AS lp, {measure} AS v FROM z, c WHERE {measure} <> 0),
    n AS (SELECT lp, v, CASE WHEN lag(lp) OVER (ORDER BY lp) = lp - 1 AND lag(v) OVER (ORDER BY lp) = v THEN 0 ELSE 1 END AS s FROM k),
    g AS (SELECT lp, v, sum(s) OVER (ORDER BY lp) AS g FROM n)
    SELECT (g - 1)::BIGINT AS run_no, min(lp)::BIGINT AS lp_start, count(*)::BIGINT AS run_len, any_value(v)::BIGINT AS v FROM g GROUP BY g"""


# --- ingest, codec and maps -------------------------------------------------------------------

@query("axis_members", f"WITH {coded('c_orders')} " + " UNION ALL ".join(
    f"SELECT DISTINCT '{d.name}' AS axis, z{i} AS code, x{i}::VARCHAR AS member FROM z" for i, d in enumerate(tables.shape("c_orders")[1])))
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cnt",))
    return axis_members(s.cube, s.books, spark)


@query("encode_rows", cells_sql("c_docs", "cnt"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_docs")
    return encode(s.rows, s.cube, s.books, {"cnt": "cnt"}).select("lp", "v")


@query("decode_cells", cells_sql("c_line", "qty"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_line", ("qty",), target=256)
    return codec.decode(s.seg, s.cube).select("lp", "v")


@query("decode_members", f"SELECT x0 AS brand, x1 AS type, x2::BIGINT AS size, cnt AS v FROM ({ROWS['c_part']})")
def _(spark, sf):
    s = tables.load(spark, sf, "c_part", ("cnt",))
    return decoded(codec.decode(s.seg, s.cube), s.cube, s.books).select("brand", "type", "size", "v")


@query("header_pairs", header_sql("c_orders", "cnt"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cnt",), target=512)
    return codec.header_pairs(s.seg, s.cube).drop("measure")


@query("rle_runs", runs_sql("c_line_month", "cnt"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_line_month", ("cnt",), mode="rle", target=1024)
    return codec.value_runs(s.seg, s.cube).drop("measure")


@query("rle_runs_sparse", runs_sql("c_supp", "cnt"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_supp", ("cnt",), mode="rle")
    return codec.value_runs(s.seg, s.cube).drop("measure")


@query("backward_map", f"SELECT (row_number() OVER (ORDER BY lp) - 1)::BIGINT AS phys, lp, v FROM ({cells_sql('c_events', 'cnt')})")
def _(spark, sf):
    s = tables.load(spark, sf, "c_events")
    return codec.backward_map(s.seg, s.cube).drop("measure")


@query("forward_map", f"""WITH k AS ({cells_sql('c_events', 'cnt')}), p AS (SELECT lp, v, row_number() OVER (ORDER BY lp) - 1 AS phys FROM k),
    t AS (WITH {coded('c_events')} SELECT c0 * c1 * c2 * c3 AS n FROM c), w AS (SELECT unnest(range(0, (SELECT n FROM t)::BIGINT, 7)) AS lp)
    SELECT w.lp, p.phys::BIGINT AS phys, coalesce(p.v, 0)::BIGINT AS v FROM w LEFT JOIN p ON w.lp = p.lp""")
def _(spark, sf):
    s = tables.load(spark, sf, "c_events")
    return codec.forward_map(s.seg, s.cube, spark.range(0, s.cube.cells, 7).withColumnRenamed("id", "lp")).drop("measure")


@query("forward_map_all", f"""WITH k AS ({cells_sql('c_events', 'cnt')}), p AS (SELECT lp, v, row_number() OVER (ORDER BY lp) - 1 AS phys FROM k), {positions_sql('c_events')}
    SELECT w.lp, p.phys::BIGINT AS phys, coalesce(p.v, 0)::BIGINT AS v FROM w LEFT JOIN p ON w.lp = p.lp""")
def _(spark, sf):
    s = tables.load(spark, sf, "c_events")
    return codec.forward_map(s.seg, s.cube, spark.range(s.cube.cells).withColumnRenamed("id", "lp")).drop("measure")


_STORED = ("c_orders", "c_line", "c_line_month", "c_events", "c_part", "c_supp", "c_docs")


def _segment_sql(cards: str, axes: int, target: int) -> str:
    """Cells of a segment of a cube whose cardinalities are a list."""
    suffix = f"coalesce(list_max(list_filter(list_transform(range(1, {axes + 1}), lambda j: list_aggregate({cards}[{axes + 1} - j:], 'product')), lambda s: s <= {target})), 1)::BIGINT"
    return f"(CASE WHEN {suffix} < list_aggregate({cards}, 'product') THEN {suffix} * greatest(1, {target} // {suffix}) ELSE {suffix} END)"


def _stored_sql(name: str, mode: str) -> str:
    axes = len(tables.shape(name)[1])
    cells, cards = " * ".join(f"c{i}" for i in range(axes)), "[" + ", ".join(f"c{i}" for i in range(axes)) + "]"
    again = "AND lag(v) OVER w = v" * (mode == "rle")
    return f"""SELECT '{name}' AS cube, '{mode}' AS mode, items::BIGINT AS items, runs::BIGINT AS runs, kept::BIGINT AS kept, cells::BIGINT AS cells, round((items + 2 * runs)::DOUBLE / cells, 6) AS stored_ratio
        FROM (SELECT count(*) AS kept, sum(s) AS runs, {'sum(s)' if mode == 'rle' else 'count(*)'} AS items, any_value(cells) AS cells FROM
            (SELECT cells, CASE WHEN lag(lp) OVER w = lp - 1 {again} THEN 0 ELSE 1 END AS s FROM (WITH {coded(name)} SELECT {lp_sql(tuple(range(axes)))} AS lp, cnt AS v, {cells} AS cells, {_segment_sql(cards, axes, 4096)} AS width FROM z, c WHERE cnt <> 0)
             WINDOW w AS (PARTITION BY lp // width ORDER BY lp)))"""


@query("compression_stats", " UNION ALL ".join(f"SELECT * FROM ({_stored_sql(n, m)})" for n in _STORED for m in ("constant", "rle")))
def _(spark, sf):
    out = None
    for name in _STORED:
        for mode in ("constant", "rle"):
            s = tables.load(spark, sf, name, ("cnt",), mode=mode)
            one = codec.stats(s.seg, s.cube).select(F.lit(name).alias("cube"), F.lit(mode).alias("mode"), "items", "runs", "kept", "cells", "stored_ratio")
            out = one if out is None else out.union(one)
    return out


_SHAPES = ("c_orders", "c_line", "c_line_month", "c_events", "c_events_h", "c_part", "c_supp", "c_docs", "c_labels", "c_conv")


def _measures_sql(name: str) -> str:
    """One row for each mode: what is stored of a whole measure, whatever the segments."""
    cells = " * ".join(f"c{i}" for i in range(len(tables.shape(name)[1])))
    return f"""SELECT '{name}' AS cube, mode, (CASE mode WHEN 'constant' THEN kept ELSE same END)::BIGINT AS items, (CASE mode WHEN 'constant' THEN stretches ELSE same END)::BIGINT AS runs,
        kept::BIGINT AS kept, cells::BIGINT AS cells, round(kept * 1000000.0 / cells)::BIGINT AS density_ppm FROM (SELECT * FROM
        (SELECT count(*) AS kept, count(*) FILTER (WHERE apart) AS stretches, count(*) FILTER (WHERE apart OR other) AS same FROM
            (SELECT lag(lp) OVER o IS DISTINCT FROM lp - 1 AS apart, lag(v) OVER o IS DISTINCT FROM v AS other FROM ({cells_sql(name, 'cnt')}) WINDOW o AS (ORDER BY lp))),
        (WITH {coded(name)} SELECT {cells} AS cells FROM c), (SELECT unnest(['constant', 'rle']) AS mode))"""


@query("compression_measures", " UNION ALL ".join(f"SELECT * FROM ({_measures_sql(n)})" for n in _SHAPES))
def _(spark, sf):
    """Items, stretches, kept cells and density of cubes from dense to sparse, in both modes."""
    out = None
    for name in _SHAPES:
        for mode in ("constant", "rle"):
            s = tables.load(spark, sf, name, ("cnt",), mode=mode)
            kept = s.seg.agg(F.coalesce(F.sum(F.expr("aggregate(runs, 0L, (s, r) -> s + r.len)")), F.lit(0)).cast("bigint").alias("kept"))
            runs_ = codec.sequences(s.seg)[0] if mode == "constant" else codec.value_runs(s.seg, s.cube)
            one = kept.join(runs_.agg(F.count("*").alias("runs")))  # one row each
            one = one.select(F.lit(name).alias("cube"), F.lit(mode).alias("mode"), F.col("kept" if mode == "constant" else "runs").alias("items"), "runs", "kept", F.lit(s.cube.cells).cast("bigint").alias("cells"), F.round(F.col("kept") * 1000000.0 / s.cube.cells).cast("bigint").alias("density_ppm"))
            out = one if out is None else out.union(one)
    return out


# --- point, slice, column files ---------------------------------------------------------------

def _point(spark, sf, where):
    s = tables.load(spark, sf, "c_orders", target=512)
    codes = {k: next(iter(v)) for k, v in search.codes_of(s.books, s.cube, where).items()}
    got = search.point(s.seg, s.cube, codes)
    return got.agg(F.max(F.when(F.col("measure") == "cnt", F.col("v"))).alias("cnt"), F.max(F.when(F.col("measure") == "cents", F.col("v"))).alias("cents"))


def _point_sql(nation, segment, priority, status, year):
    return f"SELECT coalesce(sum(cnt), 0)::BIGINT AS cnt, coalesce(sum(cents), 0)::BIGINT AS cents FROM ({ROWS['c_orders']}) WHERE x0 = {nation} AND x1 = '{segment}' AND x2 = '{priority}' AND x3 = '{status}' AND x4 = {year}"


_HERE, _GONE = ("3", "BUILDING", "1-URGENT", "F", "1996"), ("3", "BUILDING", "1-URGENT", "P", "2001")
for _name, _w in (("point_lookup", _HERE), ("point_lookup_missing", _GONE)):
    query(_name, _point_sql(*_w))(lambda spark, sf, w=_w: _point(spark, sf, {"nation": int(w[0]), "segment": w[1], "priority": w[2], "status": w[3], "year": int(w[4])}))


@query("point_lookup_scan", _point_sql(*_HERE).replace(", coalesce(sum(cents), 0)::BIGINT AS cents", ""))
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cnt",), target=512)
    w = search.codes_of(s.books, s.cube, {"nation": 3, "segment": "BUILDING", "priority": "1-URGENT", "status": "F", "year": 1996})
    lo, hi = search.ranges(s.cube, w)[0]
    assert lo == hi
    return baseline.scan_lookup(s.seg, s.cube, lo).agg(F.coalesce(F.sum("v"), F.lit(0)).cast("bigint").alias("cnt"))


@query("point_lookup_indexed", _point_sql(*_HERE))
def _(spark, sf):
    """Through the index over stored headers: of all files one is opened for each measure."""
    s = tables.load(spark, sf, "c_orders", target=512)
    w = search.codes_of(s.books, s.cube, {"nation": 3, "segment": "BUILDING", "priority": "1-URGENT", "status": "F", "year": 1996})
    found = index.build(s.seg, s.cube, f"{Scratch(spark, 'index').root}/c_orders", files=8)
    got = found.point(spark, search.ranges(s.cube, w)[0][0])
    return got.agg(F.max(F.when(F.col("measure") == "cnt", F.col("v"))).alias("cnt"), F.max(F.when(F.col("measure") == "cents", F.col("v"))).alias("cents"))


@query("index_range", f"SELECT lp, v FROM ({cells_sql('c_events', 'cnt')}) WHERE lp BETWEEN 100000 AND 200000")
def _(spark, sf):
    s = tables.load(spark, sf, "c_events", ("cnt",), target=4096)
    found = index.build(s.seg, s.cube, f"{Scratch(spark, 'index').root}/c_events", files=16)
    return codec.decode(found.segments_for(spark, [(100_000, 200_000)]), s.cube).where("lp between 100000 and 200000").select("lp", "v")


@query("slice_dice", f"WITH {coded('c_orders')} SELECT {lp_sql((0, 1, 2, 3, 4))} AS lp, cnt AS v FROM z, c WHERE x0 IN (2, 3, 7) AND x2 LIKE '%-H%' AND x4 BETWEEN 1996 AND 1998")
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cnt",), target=512)
    codes = search.codes_of(s.books, s.cube, {"nation": {2, 3, 7}, "priority": "sql:member like '%-H%'", "year": {1996, 1997, 1998}})
    return search.slice_cells(s.seg, s.cube, codes).select("lp", "v")


@query("sweep_measure", cells_sql("c_line", "qty"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_line", target=512)
    path = f"{Scratch(spark, 'column-file').root}/c_line"
    colfile.write(s.seg, s.cube, path, files=4)
    seg, cube = colfile.read(spark, path, ("qty",))
    return codec.decode(seg, cube).select("lp", "v")


@query("column_file_range", f"SELECT lp, v FROM ({cells_sql('c_line', 'qty')}) WHERE lp BETWEEN 100 AND 300")
def _(spark, sf):
    s = tables.load(spark, sf, "c_line", target=64)
    path = f"{Scratch(spark, 'column-file').root}/c_line"
    colfile.write(s.seg, s.cube, path, files=16)
    seg, cube = colfile.read(spark, path, ("qty",), [(100, 300)])
    return codec.decode(seg, cube).where("lp between 100 and 300").select("lp", "v")


@query("sweep_rows", f"SELECT sum(qty)::BIGINT AS total, count(*)::BIGINT AS n_cells FROM ({ROWS['c_line']})")
def _(spark, sf):
    return baseline.row_sweep(tables.rows(spark, sf, "c_line"), "qty")


# --- transpositions ---------------------------------------------------------------------------

METHODS = {"sort": transpose.tag_sort, "slab": transpose.slab_scatter, "merge": transpose.subrun_merge, "bucket": transpose.bucket_append,
           "hashed": transpose.tag_sort_hashed, "expand": baseline.expand_sort}


def _moved(spark, sf, name, measure, order, method, **storage):
    s = tables.load(spark, sf, name, (measure,), **storage)
    return METHODS[method](s.seg, s.cube, order)


def _transposed(spark, sf, name, measure, order, method, **storage):
    seg, cube = _moved(spark, sf, name, measure, order, method, **storage)
    return codec.decode(seg, cube).select(F.col("lp").alias("tag"), "v")


_TR = {
    "group_right": ("c_orders", "cnt", (0, 3, 4, 1, 2), ("sort", "slab", "merge", "bucket", "hashed", "expand")),
    "move_right": ("c_line_supp", "qty", (0, 2, 3, 1), ("sort", "slab", "merge", "bucket")),
    "move_right_events": ("c_events", "cnt", (0, 2, 3, 1), ("sort", "slab", "merge", "bucket")),
    "swap": ("c_line_supp", "qty", (0, 3, 2, 1), ("sort", "slab", "merge", "bucket")),
    "swap_events": ("c_events", "cnt", (0, 3, 2, 1), ("sort", "merge", "slab", "bucket")),
    "collapse_mid": ("c_orders", "cnt", (0, 2, 3, 4, 1), ("sort", "slab", "merge", "bucket")),
    "group_left": ("c_orders", "cents", (2, 3, 0, 1, 4), ("bucket", "merge", "sort", "slab")),
    "group_right_past": ("c_orders", "cents", (0, 2, 3, 1, 4), ("bucket", "merge", "sort", "slab")),
    "reverse": ("c_orders", "cnt", (4, 3, 2, 1, 0), ("sort", "merge", "slab")),
    "reverse_part": ("c_part", "cnt", (2, 1, 0), ("sort", "merge", "bucket", "slab")),
    "local": ("c_line_supp", "qty", (0, 1, 3, 2), ("slab", "bucket", "sort", "merge")),
}
for _k, (_n, _m, _o, _ways) in _TR.items():
    for _w in _ways:
        query(f"tr_{_k}_{_w}", cells_sql(_n, _m, _o, "tag"))(lambda spark, sf, a=(_n, _m, _o, _w): _transposed(spark, sf, *a, target=512))
    query(f"tr_{_k}_header", header_sql(_n, _m, _o))(
        lambda spark, sf, a=(_n, _m, _o, _ways[0]): (lambda out: codec.header_pairs(*out).drop("measure"))(_moved(spark, sf, *a, target=512)))
for _w in ("sort", "slab", "merge", "bucket"):
    query(f"tr_rle_{_w}", runs_sql("c_line_month", "cnt", (0, 1, 3, 2, 4)))(
        lambda spark, sf, w=_w: (lambda out: codec.value_runs(*out).drop("measure"))(_moved(spark, sf, "c_line_month", "cnt", (0, 1, 3, 2, 4), w, mode="rle", target=2048)))


@query("tr_auto", cells_sql("c_orders", "cnt", (0, 3, 4, 1, 2), "tag"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cnt",), target=1024)
    seg, cube = transpose.transpose(s.seg, s.cube, request.from_source(s.cube.names, ("nation", "status", "year", "segment", "priority")))
    return codec.decode(seg, cube).select(F.col("lp").alias("tag"), "v")


@query("tr_composed", cells_sql("c_orders", "cnt", (4, 0, 3, 1, 2), "tag"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cnt",), target=1024)
    seg, cube = transpose.chain(s.seg, s.cube, (0, 3, 4, 1, 2), (2, 0, 1, 3, 4))
    return codec.decode(seg, cube).select(F.col("lp").alias("tag"), "v")


@query("tr_relational", f"SELECT x0 AS nation, x3 AS status, x4::BIGINT AS year, x1 AS segment, x2 AS priority, cnt FROM ({ROWS['c_orders']})")
def _(spark, sf):
    return baseline.relational(tables.rows(spark, sf, "c_orders").select("nation", "status", F.col("year").cast("bigint").alias("year"), "segment", "priority", "cnt"), ("nation", "status", "year", "segment", "priority"))


@query("dense_2d", "SELECT (i - 1)::BIGINT AS dim, vec_id AS vec, round(embedding[i]::DOUBLE * 1000000)::BIGINT AS val FROM embeddings, range(1, 65) t(i)")
def _(spark, sf):
    return baseline.dense_2d(tables.table(spark, sf, "embeddings"), "vec_id", "embedding").withColumn("val", F.round(F.col("val") * 1000000).cast("bigint"))


@query("dense_2d_exploded", SQL["dense_2d"])
def _(spark, sf):
    return baseline.dense_2d_exploded(tables.table(spark, sf, "embeddings"), "vec_id", "embedding").withColumn("val", F.round(F.col("val") * 1000000).cast("bigint"))


_WIDE = 50


@query("tr_many_measures", f"""WITH n AS (SELECT (max(vec_id) + 1) // {_WIDE} AS rows FROM embeddings)
    SELECT 'd' || (i - 1) AS measure, (vec_id % {_WIDE} * rows + vec_id // {_WIDE})::BIGINT AS tag, round(embedding[i]::DOUBLE * 1000000)::BIGINT AS v
    FROM embeddings, range(1, 65) t(i), n WHERE round(embedding[i]::DOUBLE * 1000000)::BIGINT <> 0""")
def _(spark, sf):
    """Each component of the vectors as a measure of its own: all are turned by one plan."""
    e = tables.table(spark, sf, "embeddings")
    n = e.agg(F.coalesce(F.max("vec_id"), F.lit(-1))).first()[0] + 1
    rows, whole = n // _WIDE, max(1, -(-n // _WIDE))  # the last row may not be full: the cube holds it, tags count full rows only
    cells = e.select(F.col("vec_id").alias("lp"), F.posexplode("embedding").alias("d", "x")).select(F.concat(F.lit("d"), F.col("d").cast("string")).alias("measure"), "lp", F.round(F.col("x").cast("double") * 1000000).cast("bigint").alias("v"))
    cube = Cube((Axis("row", whole, "code"), Axis("slot", _WIDE, "code")), tuple(f"d{i}" for i in range(64)), target=500)
    seg, new = transpose.subrun_merge(codec.compress(cells, cube), cube, (1, 0))
    return codec.decode(seg, new).select("measure", F.expr(f"lp div {whole}L * {rows}L + lp % {whole}L").alias("tag"), "v")


@query("frequent_constant", f"WITH c AS (SELECT cnt AS v, count(*) AS n FROM ({ROWS['c_line']}) GROUP BY 1), z AS (WITH {coded('c_line')} SELECT c0 * c1 * c2 * c3 * c4 AS t FROM c), m AS (SELECT (t - (SELECT sum(n) FROM c))::BIGINT AS gone FROM z) SELECT (CASE WHEN gone >= (SELECT max(n) FROM c) THEN 0 ELSE (SELECT v FROM c ORDER BY n DESC, v LIMIT 1) END)::BIGINT AS constant FROM m")
def _(spark, sf):
    s = tables.load(spark, sf, "c_line", ("cnt",))
    cube = codec.with_frequent_constant(encode(s.rows, s.cube, s.books, {"cnt": "cnt"}), s.cube)
    return spark.createDataFrame([(cube.constant,)], "constant long")


# --- subruns ----------------------------------------------------------------------------------

def _stored_runs(name, measure, order, how):
    """Subruns of a request on a stored cube, each with the number of cells kept in it."""
    def run(spark, sf):
        s = tables.load(spark, sf, name, (measure,), target=512)
        plan = how(s.cube.cards)
        kept = codec.items(s.seg, s.cube).groupBy(runs.run_id(F.col("lp"), s.cube.cards, plan.key).alias("run_id")).agg(F.count("*").alias("kept"))
        return runs.boundaries(spark, s.cube.cards, order, plan).join(kept, "run_id", "left").withColumn("kept", F.coalesce("kept", F.lit(0).cast("bigint")))
    return run


def _stored_runs_sql(name, measure, order, key):
    """The same by enumeration of all positions; ``key`` coordinates name a subrun."""
    axes = range(len(order))
    z = ", ".join(f"lp // ({' * '.join(['1', *[f'c{j}' for j in axes if j > i]])}) % c{i} AS z{i}" for i in axes)
    return f"""WITH {coded(name)}, {positions_sql(name)}, p AS (SELECT lp, {z} FROM w, c), a AS (SELECT lp, {lp_sql(order)} AS tag, {lp_sql(key)} AS run FROM p, c),
    k AS (SELECT {lp_sql(key)} AS run, count(*) AS kept FROM z, c WHERE {measure} <> 0 GROUP BY 1)
    SELECT run::BIGINT AS run_id, min(lp)::BIGINT AS lp_start, count(*)::BIGINT AS cells, arg_min(tag, lp)::BIGINT AS tag_start, coalesce(any_value(kept), 0)::BIGINT AS kept FROM a LEFT JOIN k USING (run) GROUP BY run"""


query("runs_move_right", _stored_runs_sql(*_TR["move_right"][:3], (1,)))(_stored_runs(*_TR["move_right"][:3], lambda cards: runs.move_right(cards, 1, 3)))
query("runs_swap", _stored_runs_sql(*_TR["swap"][:3], (0, 1, 2)))(_stored_runs(*_TR["swap"][:3], lambda cards: runs.swap(cards, 1, 3)))
query("runs_swap_chained", _stored_runs_sql(*_TR["swap"][:3], (1, 2)))(_stored_runs(*_TR["swap"][:3], lambda cards: runs.swap(cards, 1, 3, "chained")))
_GENERAL = ("c_orders", "cnt", (4, 3, 0, 1, 2))
query("runs_general", _stored_runs_sql(*_GENERAL, (3, 4)))(_stored_runs(*_GENERAL, lambda cards: runs.plan(cards, _GENERAL[2])))
for _k in ("group_right", "swap_events", "reverse_part"):
    _n, _m, _o, _ = _TR[_k]
    query(f"runs_measured_{_k}", f"""WITH {coded(_n)}, t AS (SELECT {lp_sql(tuple(range(len(_o))))} AS lp, {lp_sql(_o)} AS tag FROM z, c)
        SELECT (1 + count(*) FILTER (WHERE down))::BIGINT AS runs FROM (SELECT tag < lag(tag) OVER (ORDER BY lp) AS down FROM t)""")(
        lambda spark, sf, a=(_n, _m, _o): (lambda s: runs.measured(codec.items(s.seg, s.cube), s.cube, a[2]).select("runs"))(tables.load(spark, sf, a[0], (a[1],), target=512)))


# --- aggregation ------------------------------------------------------------------------------

def _named(s, out, cube, *cols):
    return decoded(out, cube, s.books).select(*cube.names, *cols)


def _collapse(name, measure, axes, aggs=("sum",), via="direct", **storage):
    def run(spark, sf):
        s = tables.load(spark, sf, name, (measure,), **storage)
        out, cube = aggregate.collapse(s.seg, s.cube, axes, aggs, via=via)
        return _named(s, out, cube, *[F.col(a).alias("total") if a == "sum" else F.col(a) for a in aggs], "n_cells")
    return run


def _group_sql(name, measure, keep, more=""):
    dims = tables.shape(name)[1]
    cols = ", ".join(f"x{i}{'::BIGINT' if dims[i].kind == 'code' else ''} AS {dims[i].name}" for i in keep)
    return f"SELECT {cols}, sum({measure})::BIGINT AS total{more}, count(*)::BIGINT AS n_cells FROM ({ROWS[name]}) GROUP BY {', '.join(f'x{i}' for i in keep)}"


query("agg_collapse_year", _group_sql("c_orders", "cnt", (0, 1, 2, 3)))(_collapse("c_orders", "cnt", ("year",)))
query("agg_collapse_mid_direct", _group_sql("c_orders", "cents", (0, 2, 3, 4)))(_collapse("c_orders", "cents", ("segment",)))
query("agg_collapse_mid_transpose", _group_sql("c_orders", "cents", (0, 2, 3, 4)))(_collapse("c_orders", "cents", ("segment",), via="transpose", target=512))
query("agg_to_year", _group_sql("c_orders", "cnt", (4,)))(_collapse("c_orders", "cnt", ("nation", "segment", "priority", "status")))
query("agg_rle_sum", _group_sql("c_line_month", "cnt", (0, 1, 3)))(_collapse("c_line_month", "cnt", ("number", "tax"), mode="rle"))
query("agg_rle_sum_transpose", _group_sql("c_line_month", "cnt", (0, 1, 3)))(_collapse("c_line_month", "cnt", ("number", "tax"), via="transpose", mode="rle", target=2048))
query("agg_all_cells", f"""WITH {coded('c_part')}, g AS (SELECT x0 AS brand, sum(most) AS t, count(*) AS n, max(most) AS hi, min(most) AS lo FROM z GROUP BY x0)
    SELECT brand, t::BIGINT AS total, (c1 * c2)::BIGINT AS count, (CASE WHEN n < c1 * c2 THEN least(lo, 0) ELSE lo END)::BIGINT AS min, hi::BIGINT AS max, n::BIGINT AS n_cells FROM g, c""")(
    _collapse("c_part", "most", ("type", "size"), ("sum", "count", "min", "max")))
query("agg_groupby_rows", _group_sql("c_orders", "cents", (0, 3)))(
    lambda spark, sf: baseline.groupby(tables.rows(spark, sf, "c_orders").withColumn("nation", F.col("nation").cast("bigint")), ("nation", "status"), "cents"))


@query("agg_fixed_prefix", f"SELECT x4::BIGINT AS year, sum(cnt)::BIGINT AS total FROM ({ROWS['c_orders']}) WHERE x0 = 3 AND x1 = 'BUILDING' GROUP BY x4")
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cnt",), target=512)
    part = search.slice_cells(s.seg, s.cube, search.codes_of(s.books, s.cube, {"nation": 3, "segment": "BUILDING"}))
    return decoded(part, s.cube, s.books).groupBy("year").agg(F.sum("v").cast("bigint").alias("total"))


@query("agg_moments", f"""WITH {coded('c_part')}, g AS (SELECT x0 AS brand, sum(most) AS t, sum(most::HUGEINT * most) AS q, any_value(c1 * c2) AS n FROM z, c GROUP BY x0)
    SELECT brand, round(t::DOUBLE / n * 100)::BIGINT AS mean, round((n * q - t::HUGEINT * t)::DOUBLE / (n * (n - 1)))::BIGINT AS variance, round(sqrt((n * q - t::HUGEINT * t)::DOUBLE / (n * (n - 1))) * 100)::BIGINT AS deviation FROM g""")
def _(spark, sf):
    """Mean, variance and deviation over all cells of a group, removed ones included."""
    s = tables.load(spark, sf, "c_part", ("most",))
    out, cube = aggregate.collapse(s.seg, s.cube, ("type", "size"), ("avg", "var", "stddev"))
    return decoded(out, cube, s.books).select("brand", F.round(F.col("avg") * 100).cast("bigint").alias("mean"), F.round("var").cast("bigint").alias("variance"), F.round(F.col("stddev") * 100).cast("bigint").alias("deviation"))


@query("agg_weighted_average", f"SELECT x0 AS flag, x1 AS status, round(sum(qty * cnt) * 10000.0 / sum(cnt))::BIGINT AS wavg, sum(cnt)::BIGINT AS weight FROM ({ROWS['c_line']}) GROUP BY x0, x1")
def _(spark, sf):
    s = tables.load(spark, sf, "c_line", ("cnt", "qty"))
    out = aggregate.weighted_average(s.seg, s.cube, ("number", "year", "discount"), "qty", "cnt")
    cube = aggregate.reduced_cube(s.cube, ("number", "year", "discount"))
    return _named(s, out.withColumn("wavg", F.round(F.col("wavg") * 10000).cast("bigint")), cube, "wavg", "weight")


@query("agg_lattice", f"""SELECT coalesce(x0::VARCHAR, 'all') AS nation, coalesce(x3, 'all') AS status, sum(cents)::BIGINT AS total FROM ({ROWS['c_orders']}) GROUP BY GROUPING SETS ((x0, x3), (x0), (x3), ())""")
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cents",))
    out = None
    for keep, (df, cube) in aggregate.lattice(s.seg, s.cube, [("nation", "status"), ("nation",), ("status",), ()]).items():
        one = decoded(df, cube, s.books) if keep else df
        one = one.select(*[F.col(n).cast("string").alias(n) if n in keep else F.lit("all").alias(n) for n in ("nation", "status")], F.col("sum").cast("bigint").alias("total"))
        out = one if out is None else out.union(one)
    return out


# --- cost model and chooser -------------------------------------------------------------------

#: Free parameter values; tests try the claimed order of costs over all of them.
_GRID = {"buffers": (4, 8, 32, 128), "blocks": (100, 1000, 10000, 100000), "runs": (2, 8, 70, 560, 10080, 50000), "points": (1, 10, 100), "buckets": (4, 70, 3000)}
#: Requests on the lines of one supplier, a cube of five axes: those from x to y change places with those from y to t.
_PARTS = ((0, 1, 2), (0, 2, 5), (0, 3, 5), (1, 3, 5))
_PART_AXES = ("flag", "status", "number", "year", "discount")
_PART_BLOCK = 10


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parameter points of the cubes of all suppliers: each with four requests and four numbers of buffers."""
    cells = tables.shape("c_line")[0](spark, sf_dir).select(F.col("supp").alias("part"), *_PART_AXES).distinct()
    cubes = cells.groupBy("part").agg(F.count("*").alias("items"), *[F.size(F.collect_set(a)).cast("bigint").alias(f"c{i}") for i, a in enumerate(_PART_AXES)])

    def product(a, b):
        out = F.lit(1).cast("bigint")
        for i in range(a, b):
            out = out * F.col(f"c{i}")
        return out

    swaps = F.inline(F.array(*[F.struct(F.lit(f"{x},{y},{t}").alias("request"), product(0, x).alias("points"), product(y, t).alias("buckets"), F.least(product(x, y), product(y, t)).alias("runs")) for x, y, t in _PARTS]))
    out = cubes.select("part", "items", swaps).withColumn("buffers", F.explode(F.array(*[F.lit(w).cast("bigint") for w in _GRID["buffers"]])))
    out = out.withColumn("block", F.lit(_PART_BLOCK).cast("bigint")).withColumn("axes", F.lit(len(_PART_AXES)).cast("bigint")).withColumn("header", F.lit(0).cast("bigint"))
    return out.withColumn("blocks", F.expr("(items + block - 1) div block"))


def _parts_sql() -> str:
    """The same points, with rounds and block accesses, as CTE k."""
    def product(a, b):
        return " * ".join(["1", *[f"c{i}" for i in range(a, b)]])
    def r(n, fan):
        return f"list_min(list_filter(range(0, 40), lambda r: {fan}::DOUBLE ** r >= {n}))"
    swaps = " UNION ALL ".join(f"SELECT part, items, '{x},{y},{t}' AS request, {product(0, x)} AS points, {product(y, t)} AS buckets, least({product(x, y)}, {product(y, t)}) AS runs FROM d" for x, y, t in _PARTS)
    return f"""WITH l AS (SELECT DISTINCT l_suppkey AS part, l_returnflag AS x0, l_linestatus AS x1, l_linenumber AS x2, year(l_shipdate) AS x3, round(l_discount * 100)::BIGINT AS x4 FROM lineitem),
    d AS (SELECT part, count(*) AS items, {', '.join(f'count(DISTINCT x{i}) AS c{i}' for i in range(5))} FROM l GROUP BY part),
    g AS (SELECT *, (items + {_PART_BLOCK - 1}) // {_PART_BLOCK} AS blocks FROM ({swaps}), (SELECT unnest([{', '.join(map(str, _GRID['buffers']))}])::BIGINT AS buffers)),
    m AS (SELECT *, {r('blocks', 'buffers')} AS rg, {r('runs', 'buffers')} AS rs, {r('items', '2')} AS bg, {r('runs', '2')} AS bs FROM g),
    k AS (SELECT *, 2 * (rg * (blocks - 1) + 1) AS sort_io, 2 * blocks AS slab_io, 2 * (rs * (blocks - 1) + 1) AS merge_io, 4 * blocks + points * buckets AS bucket_io FROM m)"""


@query("cost_grid", _parts_sql() + " " + " UNION ALL ".join(
    f"SELECT '{m}' AS method, part::BIGINT AS part, request, buffers::BIGINT AS buffers, blocks::BIGINT AS blocks, runs::BIGINT AS runs, points::BIGINT AS points, buckets::BIGINT AS buckets, ({m}_io)::BIGINT AS io_blocks, ({c})::BIGINT AS cpu_ops FROM k"
    for m, c in (("sort", "items * (16 + bg)"), ("slab", "items * 16"), ("merge", "items * (16 + bs)"), ("bucket", "items * 8"))))
def _(spark, sf):
    both = [(m, *cost.columns(m)) for m in cost.METHODS]
    return parts(spark, sf).select("part", "request", "buffers", "blocks", "runs", "points", "buckets", F.inline(F.array(*[
        F.struct(F.lit(m).alias("method"), io.cast("bigint").alias("io_blocks"), cpu.cast("bigint").alias("cpu_ops")) for m, io, cpu in both])))


_ENVS = ((8, 1000), (64, 1000), (16, 4096))
_PRICED = {"group_right": (1, 3, 5), "move_right": (1, 2, 4), "move_right_events": (1, 2, 4), "collapse_mid": (1, 2, 5)}


def _priced_sql(request_: str, x: int, y: int, t: int) -> str:
    name, measure, order, _ = _TR[request_]
    def product(a, b):
        return " * ".join(["1", *[f"c{i}" for i in range(a, b)]])
    return f"""SELECT * FROM (WITH {coded(name)} SELECT '{request_}' AS request, {len(order)} AS axes, (SELECT count(*) FROM z WHERE {measure} <> 0) AS items, {product(0, x)} AS points, {product(y, t)} AS buckets, least({product(x, y)}, {product(y, t)}) AS runs FROM c)"""


@query("cost_table", f"""WITH t AS ({' UNION ALL '.join(_priced_sql(k, *cut) for k, cut in _PRICED.items())}),
    k AS (SELECT *, (items + block - 1) // block AS n FROM t, (VALUES {', '.join(map(str, _ENVS))}) e(buffers, block)),
    r AS (SELECT *, list_min(list_filter(range(0, 40), lambda r: buffers::DOUBLE ** r >= n)) AS rg, list_min(list_filter(range(0, 40), lambda r: buffers::DOUBLE ** r >= runs)) AS rs,
        list_min(list_filter(range(0, 40), lambda r: 2::DOUBLE ** r >= items)) AS bg, list_min(list_filter(range(0, 40), lambda r: 2::DOUBLE ** r >= runs)) AS bs FROM k)
    """ + " UNION ALL ".join(f"SELECT '{m}' AS method, request, buffers::BIGINT AS buffers, block::BIGINT AS block, items::BIGINT AS items, runs::BIGINT AS runs, ({io})::BIGINT AS io_blocks, (items * ({cpu}))::BIGINT AS cpu_ops FROM r" for m, io, cpu in (
        ("sort", "2 * (rg * (n - 1) + 1)", "4 * (axes - 1) + bg"), ("slab", "2 * n", "4 * (axes - 1)"), ("merge", "2 * (rs * (n - 1) + 1)", "4 * (axes - 1) + bs"), ("bucket", "4 * n + points * buckets", "2 * (axes - 1)"))))
def _(spark, sf):
    """What requests on stored cubes cost: items, members and subruns are those of the given tables."""
    out, held = [], {}
    for k in _PRICED:
        name, measure, order, _ = _TR[k]
        if name not in held:
            s = tables.load(spark, sf, name, (measure,))
            held[name] = s.cube, int(s.seg.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])
        cube, items = held[name]
        for w, b in _ENVS:
            p = chooser.params(cube, order, Env(w, b), items)
            out += [(m, k, w, b, items, p.runs, cost.io(m, p), cost.cpu(m, p)) for m in cost.METHODS]
    return spark.createDataFrame(out, "method string, request string, buffers long, block long, items long, runs long, io_blocks long, cpu_ops long")


_RULES = {
    "sort over slab when blocks > buffers": ("blocks > buffers", "sort_io <= slab_io"), "merge over slab when runs > buffers": ("runs > buffers", "merge_io <= slab_io"),
    "bucket over slab": ("true", "bucket_io <= slab_io"), "sort over bucket when blocks > buffers": ("blocks > buffers", "sort_io <= bucket_io"),
    "merge never over sort when runs <= blocks": ("runs <= blocks", "merge_io > sort_io"),
}


@query("observations", _parts_sql() + " " + " UNION ALL ".join(
    f"SELECT '{n}' AS rule, count(*)::BIGINT AS points, count(*) FILTER (WHERE {bad})::BIGINT AS violations FROM k WHERE {when}" for n, (when, bad) in _RULES.items()))
def _(spark, sf):
    g = parts(spark, sf)
    for m in cost.METHODS:
        g = g.withColumn(f"{m}_io", cost.columns(m)[0])
    counts = [F.struct(F.lit(n).alias("rule"), F.count_if(F.expr(when)).alias("points"), F.count_if(F.expr(f"({when}) and ({bad})")).alias("violations")) for n, (when, bad) in _RULES.items()]
    return g.agg(F.array(*counts).alias("rules")).select(F.inline("rules"))


#: Counted in literal mode: request, cube, measure, order, SQL of the number of subruns, and of a bucket.
_ROUNDS = (("group_right", "c_orders", "cnt", (0, 3, 4, 1, 2), "c3 * c4", "z0, z3, z4", "c0 * c3 * c4"), ("reverse_part", "c_part", "cnt", (2, 1, 0), "c0 * c1", None, None),
           ("collapse_mid", "c_orders", "cnt", (0, 2, 3, 4, 1), "c1", "z0, z2, z3, z4", "c0 * c2 * c3 * c4"))
_FAN, _ITEMS = 3, 64


def _rounds_sql(request_, name, measure, _, s, bucket, most) -> str:
    def r(n):
        return f"list_min(list_filter(range(0, 40), lambda r: {_FAN}::DOUBLE ** r >= {n}))::BIGINT"
    z = f"WITH {coded(name)}, k AS (SELECT * FROM z WHERE {measure} <> 0)"
    out = f"""SELECT * FROM ({z} SELECT '{request_}' AS request, 'sort' AS method, {r(f'ceil(n / {_ITEMS}.0)')} AS rounds, 0::BIGINT AS flushes, 0::BIGINT AS most_flushes FROM (SELECT count(*) AS n FROM k))
        UNION ALL SELECT * FROM ({z} SELECT '{request_}', 'merge', {r(s)}, 0::BIGINT, 0::BIGINT FROM c)"""
    return out if bucket is None else out + f"""
        UNION ALL SELECT * FROM ({z} SELECT '{request_}', 'bucket', 0::BIGINT, (SELECT count(*) FILTER (WHERE n % {_ITEMS} > 0) FROM (SELECT count(*) AS n FROM k GROUP BY {bucket}))::BIGINT, ({most})::BIGINT FROM c)"""


@query("rounds_measured", " UNION ALL ".join(_rounds_sql(*x) for x in _ROUNDS))
def _(spark, sf):
    """Merge rounds and bucket flushes as counted while blocks, subruns and buckets were worked off literally."""
    out, scratch, env = [], Scratch(spark, "literal"), Env(_FAN, _ITEMS)
    for k, (request_, name, measure, order, _, bucket, _) in enumerate(_ROUNDS):
        s = tables.load(spark, sf, name, (measure,), target=512)
        ways = {"sort": lambda log, at: transpose.tag_sort(s.seg, s.cube, order, env, _FAN, at, log), "merge": lambda log, at: transpose.subrun_merge(s.seg, s.cube, order, env, fan_in=_FAN, log=log, scratch=at)}
        if bucket:
            ways["bucket"] = lambda log, at: transpose.bucket_append(s.seg, s.cube, order, env, at, log)
        for method, way in ways.items():
            log: dict = {}
            got = ledger.run(spark, lambda w=way, log=log: w(log, Scratch(spark, f"literal-{k}-{method}"))[0], log)
            out.append((request_, method, int(log.get("rounds", 0)), int(log.get("flushes", 0)), int(log.get("points", 0) * log.get("buckets", 0))))
    return spark.createDataFrame(out, "request string, method string, rounds long, flushes long, most_flushes long")


_DEARER = {"printed": "(points * buckets + 2)::DOUBLE / (blocks - 1) + 2", "exact": "(points * buckets + 2)::DOUBLE / (2 * (blocks - 1)) + 2"}


@query("observation_merge_bucket", _parts_sql() + " " + " UNION ALL ".join(
    f"""SELECT '{n}' AS rule, count(*) FILTER (WHERE said)::BIGINT AS points, count(*) FILTER (WHERE said AND merge_real <= bucket_real)::BIGINT AS false_alarms, count(*) FILTER (WHERE NOT said AND merge_real > bucket_real + 1e-6)::BIGINT AS missed
    FROM (SELECT CASE WHEN blocks < 2 THEN false ELSE ln(runs) / ln(buffers) > {t} END AS said, 2 * (ln(runs) / ln(buffers) * (blocks - 1) + 1) AS merge_real, (4 * blocks + points * buckets)::DOUBLE AS bucket_real FROM k)""" for n, t in _DEARER.items()))
def _(spark, sf):
    """Where merging is said to be dearer than buckets, by the printed threshold and by subtraction, against real-valued costs."""
    deep = F.log(F.col("runs").cast("double")) / F.log(F.col("buffers").cast("double"))
    kd = F.col("points") * F.col("buckets")
    merge, bucket = 2 * (deep * (F.col("blocks") - 1) + 1), (4 * F.col("blocks") + kd).cast("double")
    counts = []
    for n, by in (("printed", F.col("blocks") - 1), ("exact", 2 * (F.col("blocks") - 1))):
        said = F.when(F.col("blocks") < 2, False).otherwise(deep > (kd + 2).cast("double") / by + 2)
        counts.append(F.struct(F.lit(n).alias("rule"), *[F.count_if(x).alias(k) for k, x in (("points", said), ("false_alarms", said & (merge <= bucket)), ("missed", ~said & (merge > bucket + 1e-6)))]))
    return parts(spark, sf).agg(F.array(*counts).alias("rules")).select(F.inline("rules"))


def _chooser_sql() -> str:
    """Every order of five axes: its slab, its fewest subruns by trying each set of fixed axes, its block swap by trying each, and what each rule takes."""
    names = [d.name for d in tables.shape("c_orders")[1]]
    five = ", ".join(f"range(5) t{k}(i{k})" for k in range(5))
    apart = " AND ".join(f"i{a} <> i{b}" for a in range(5) for b in range(a))

    def product(of):
        return f"coalesce(list_aggregate({of}, 'product'), 1)::BIGINT"

    def least(fan, n):
        return f"list_min(list_filter(range(0, 40), lambda r: {fan}::DOUBLE ** r >= {n}))"

    def first(*keys):
        """The method that comes first by the keys' lists, then as listed."""
        rows = ", ".join("[" + ", ".join(f"{k}.{m}::DOUBLE" for k in keys) + f", {n}]" for n, m in enumerate(cost.METHODS))
        return f"['{"', '".join(cost.METHODS)}'][list_min([{rows}])[{len(keys) + 1}]::BIGINT + 1]"

    return f"""WITH {coded('c_orders')}, a AS (SELECT [c0, c1, c2, c3, c4] AS c, n, ceil(n / 64.0)::BIGINT AS blocks FROM c, (SELECT count(*) AS n FROM z WHERE cnt <> 0)),
    o AS (SELECT [i0, i1, i2, i3, i4] AS o FROM {five} WHERE {apart}),
    m AS (SELECT *, list_filter(range(0, 5), lambda k: o[k + 1] <> k) AS moved, list_transform(o, lambda x: c[x + 1]) AS turned FROM o, a),
    s AS (SELECT *, {product('c[list_min(moved) + 1:]')} AS slab, {product('c[list_max(moved) + 2:]')} AS unit,
        (SELECT min({product('list_transform(list_filter(range(0, 5), lambda x: (k >> x) & 1 = 1), lambda x: c[x + 1])')}) FROM range(32) f(k)
         WHERE list_filter(o, lambda x: (k >> x) & 1 = 0) = list_sort(list_filter(o, lambda x: (k >> x) & 1 = 0))) AS runs, {_segment_sql('c', 5, 4096)} AS width, {_segment_sql('turned', 5, 4096)} AS width_after FROM m),
    w AS (SELECT x, y, t, range(0, x) || range(y, t) || range(x, y) || range(t, 5) AS o FROM range(5) a(x), range(5) b(y), range(6) d(t) WHERE x < y AND y < t),
    p AS (SELECT s.*, w.x IS NOT NULL AS swap, CASE WHEN w.x IS NULL THEN 1 ELSE {product('c[1:w.x]')} END AS points, CASE WHEN w.x IS NULL THEN 1 ELSE {product('c[w.y + 1:w.t]')} END AS buckets FROM s LEFT JOIN w USING (o)),
    q AS (SELECT *, slab <= budget AS slab_fits, swap AND buckets * 64 <= greatest(budget, 512) AS bucket_fits, CASE WHEN slab // unit <= budget THEN 1 ELSE 0 END AS blocks_fit FROM p, (SELECT unnest([100, 1000, 10000, 1000000])::BIGINT AS budget)),
    i AS (SELECT *, {{'sort': 2 * ({least(8, 'blocks')} * (blocks - 1) + 1), 'slab': CASE WHEN slab_fits THEN 2 * blocks ELSE 'inf'::DOUBLE END, 'merge': 2 * ({least(8, 'runs')} * (blocks - 1) + 1), 'bucket': CASE WHEN bucket_fits THEN 4 * blocks + points * buckets ELSE 'inf'::DOUBLE END}} AS io,
        {{'sort': n * (16 + {least(2, 'n')}), 'slab': n * 16, 'merge': n * (16 + {least(2, 'runs')}), 'bucket': n * 8}} AS cpu,
        {{'sort': 2.0 * n, 'slab': CASE WHEN blocks_fit = 0 THEN 'inf'::DOUBLE WHEN width % slab = 0 AND width = width_after THEN 0 ELSE n::DOUBLE END,
          'merge': CASE WHEN runs <= 1 << 20 THEN n * (1 + ln(1 + runs) / 64) + runs ELSE 'inf'::DOUBLE END, 'bucket': CASE WHEN bucket_fits AND points * buckets <= 1 << 20 THEN n * (1 + ln(1 + buckets) / 64) ELSE 'inf'::DOUBLE END}} AS shuffled FROM q)
    SELECT list_aggregate(list_transform(o, lambda x: ['{"', '".join(names)}'][x + 1]), 'string_agg', ',') AS request, budget, rule, CASE WHEN len(moved) = 0 THEN 'none'
        WHEN rule = 'exact' THEN {first('io', 'cpu')} WHEN rule = 'spark' THEN {first('shuffled', 'io', 'cpu')}
        WHEN slab_fits THEN 'slab' WHEN bucket_fits AND blocks > 1 AND ln(runs) / ln(8) > (points * buckets + 2)::DOUBLE / (blocks - 1) + 2 THEN 'bucket' WHEN blocks > runs THEN 'merge' ELSE 'sort' END AS method
    FROM i, (SELECT unnest(['printed', 'exact', 'spark']) AS rule)"""


@query("chooser_grid", _chooser_sql())
def _(spark, sf):
    """Each order of the orders cube under four memory budgets and three rules."""
    s = tables.load(spark, sf, "c_orders", ("cnt",))
    n = int(s.seg.agg(F.sum("n")).first()[0])
    out = []
    for order in permutations(range(5)):
        for room in (100, 1000, 10_000, 1_000_000):
            for rule in ("printed", "exact", "spark"):
                d = chooser.choose(s.cube, order, Env(8, 64, room), n, rule=rule)
                out.append((",".join(s.cube.names[i] for i in order), room, rule, d.method))
    return spark.createDataFrame(out, "request string, budget long, rule string, method string")


@query("ledger_methods")
def _(spark, sf):
    """Measured counters of the four methods on one request."""
    scratch = Scratch(spark, "ledger")
    s = tables.load(spark, sf, "c_orders", ("cnt",), target=1024)
    seg = scratch.write(s.seg, "segments")
    out = []
    for m in ("sort", "slab", "merge", "bucket"):
        got = ledger.run(spark, lambda m=m: METHODS[m](seg, s.cube, (0, 3, 4, 1, 2))[0])
        out.append((m, got.rows, got.stages, got.tasks, got.shuffle_bytes, got.shuffle_records, got.spill_bytes, got.seconds))
    return spark.createDataFrame(out, "method string, segments long, stages long, tasks long, shuffle_bytes long, shuffle_records long, spill_bytes long, seconds double")


# --- cube algebra and SQL surface ---------------------------------------------------------------

@query("cube_add", f"WITH {coded('c_orders')} SELECT {lp_sql((0, 1, 2, 3, 4))} AS lp, (cnt + cents)::BIGINT AS v FROM z, c")
def _(spark, sf):
    a, b = tables.load(spark, sf, "c_orders", ("cnt",)), tables.load(spark, sf, "c_orders", ("cents",))
    turned, cube = transpose.tag_sort(b.seg, b.cube, (4, 0, 1, 2, 3))
    seg, out = algebra.combine("add", a.seg, a.cube, turned, cube)
    return codec.decode(seg, out).select("lp", "v")


@query("cube_join", f"WITH {coded('c_orders')} SELECT {lp_sql((0, 1, 2, 3, 4))} AS lp, cnt AS a, cents AS b FROM z, c")
def _(spark, sf):
    a, b = tables.load(spark, sf, "c_orders", ("cnt",)), tables.load(spark, sf, "c_orders", ("cents",))
    return algebra.join_cells(a.seg, a.cube, b.seg, b.cube, "inner")


@query("cube_scalar", f"WITH {coded('c_part')} SELECT {lp_sql((0, 1, 2))} AS lp, (cnt * 3)::BIGINT AS v FROM z, c")
def _(spark, sf):
    s = tables.load(spark, sf, "c_part", ("cnt",))
    seg, cube = algebra.scalar("mul", s.seg, s.cube, 3)
    return codec.decode(seg, cube).select("lp", "v")


@query("udtf_decode", cells_sql("c_part", "cnt"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_part", ("cnt",))
    sqlsurface.register_table_functions(spark)
    sqlsurface.views(s.seg, s.cube, "part_cube")
    return spark.sql("select d.lp, d.v from part_cube_segments s, lateral runcube_decode(s.runs, s.vals) d")


@query("sql_functions", cells_sql("c_part", "cnt", (2, 1, 0), "tag"))
def _(spark, sf):
    s = tables.load(spark, sf, "c_part", ("cnt",))
    sqlsurface.register_functions(spark, "part_cube", s.cube, (2, 1, 0))
    sqlsurface.views(s.seg, s.cube, "part_cube")
    return spark.sql("select part_cube_tag(lp) as tag, v from part_cube_cells")


# --- surrounding operators ----------------------------------------------------------------------

def _orders(spark, sf):
    return tables.orders_rows(spark, sf)


_O = "(SELECT c_nationkey AS nation, c_mktsegment AS segment, o_orderpriority AS priority, o_orderstatus AS status, year(o_orderdate)::INTEGER AS year, round(o_totalprice * 100)::BIGINT AS price FROM orders JOIN customer ON o_custkey = c_custkey)"


@query("scan_filter", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderstatus = 'F' AND o_orderdate >= TIMESTAMP '1997-01-01'")
def _(spark, sf):
    return tables.table(spark, sf, "orders").where("o_orderstatus = 'F' and o_orderdate >= timestamp_ntz'1997-01-01'").select("o_orderkey", "o_custkey")


@query("project_axes", "SELECT l_orderkey, l_linenumber, (year(l_shipdate) * 12 + month(l_shipdate))::INTEGER AS month_no, floor(l_quantity / 10)::BIGINT AS band FROM lineitem")
def _(spark, sf):
    return tables.table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", (F.year("l_shipdate") * 12 + F.month("l_shipdate")).alias("month_no"), F.floor(F.col("l_quantity") / 10).alias("band"))


@query("join_broadcast", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def _(spark, sf):
    s, n, r = (tables.table(spark, sf, t) for t in ("supplier", "nation", "region"))
    return s.join(n, s.s_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).select("s_suppkey", "n_name", "r_name")


@query("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
def _(spark, sf):
    c, o = tables.table(spark, sf, "customer"), tables.table(spark, sf, "orders").where("o_orderstatus = 'P'")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@query("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(spark, sf):
    c, o = tables.table(spark, sf, "customer"), tables.table(spark, sf, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


_ISLANDS = f"""k AS ({cells_sql('c_part', 'cnt')}), g AS (SELECT lp, lp - row_number() OVER (ORDER BY lp) AS g FROM k), s AS (SELECT min(lp) AS a, max(lp) + 1 AS b FROM g GROUP BY g)"""


@query("join_range_runs", f"WITH {_ISLANDS}, w AS (SELECT unnest(range(0, 1000, 3)) AS lp) SELECT w.lp, s.a::BIGINT AS run_start FROM w JOIN s ON w.lp >= s.a AND w.lp < s.b")
def _(spark, sf):
    return _range_runs(spark, sf, lambda cells: spark.range(0, 1000, 3))


@query("join_range_runs_all", f"WITH {_ISLANDS}, {positions_sql('c_part')} SELECT w.lp, s.a::BIGINT AS run_start FROM w JOIN s ON w.lp >= s.a AND w.lp < s.b")
def _(spark, sf):
    return _range_runs(spark, sf, spark.range)


def _range_runs(spark, sf, ask):
    """Positions in stretches: an equi-join on the block of positions both reach, then the exact test."""
    s = tables.load(spark, sf, "c_part", ("cnt",))
    starts, ends = codec.sequences(s.seg)
    run = following(starts.select(F.col("lp").alias("at"), F.lit(1).alias("s")).union(ends.select(F.col("end").alias("at"), F.lit(-1).alias("s"))), "at", "b", s.cube.cells + 1).where("s = 1").select(F.col("at").alias("a"), "b")
    run = run.withColumn("block", F.explode(F.expr("sequence(a div 64, (b - 1) div 64)")))
    want = ask(s.cube.cells).select(F.col("id").alias("lp"), F.expr("id div 64").alias("block"))
    return want.join(run, "block").where("lp >= a and lp < b").select("lp", F.col("a").alias("run_start"))


@query("asof_cell", f"WITH k AS ({cells_sql('c_part', 'cnt')}), w AS (SELECT unnest(range(0, 3000, 11)) AS lp) SELECT w.lp, max(k.lp)::BIGINT AS last_lp, arg_max(k.v, k.lp)::BIGINT AS v FROM w JOIN k ON k.lp <= w.lp GROUP BY w.lp")
def _(spark, sf):
    return _asof(spark, sf, lambda cells: spark.range(0, 3000, 11), 3000)


@query("asof_cell_all", f"WITH k AS ({cells_sql('c_part', 'cnt')}), {positions_sql('c_part')} SELECT w.lp, k.lp::BIGINT AS last_lp, k.v::BIGINT AS v FROM w ASOF JOIN k ON w.lp >= k.lp")
def _(spark, sf):
    return _asof(spark, sf, spark.range)


def _asof(spark, sf, ask, reach=0):
    """The last kept cell at or before a position: both in one order, cut into ranges, the last of the ranges before carried in."""
    s = tables.load(spark, sf, "c_part", ("cnt",))
    both = codec.decode(s.seg, s.cube).select("lp", "v", F.lit(0).alias("ask")).union(ask(s.cube.cells).select(F.col("id").alias("lp"), F.lit(None).cast("bigint").alias("v"), F.lit(1).alias("ask")))
    cut = ranged(both, "lp", max(s.cube.cells, reach), 64)
    cell = F.when(F.col("ask") == 0, F.struct("lp", "v"))
    edge = cut.groupBy("range_no").agg(F.max(cell).alias("edge")).withColumn("before", F.last("edge", True).over(W.orderBy("range_no").rowsBetween(W.unboundedPreceding, -1))).drop("edge")
    own = F.last(cell, True).over(W.partitionBy("range_no").orderBy("lp", "ask").rowsBetween(W.unboundedPreceding, 0))
    out = cut.withColumn("own", own).join(edge, "range_no").where("ask = 1").withColumn("c", F.coalesce("own", "before")).where("c is not null")
    return out.select("lp", F.col("c.lp").alias("last_lp"), F.col("c.v").alias("v"))


@query("interval_overlap", f"WITH {_ISLANDS}, w AS (SELECT i * 50 AS x, i * 50 + 20 AS y FROM range(0, 60) t(i)) SELECT x::BIGINT AS x, a::BIGINT AS a, b::BIGINT AS b FROM w JOIN s ON a < y AND x < b")
def _(spark, sf):
    return _overlap(spark, sf, lambda cells: spark.range(60), 20)


@query("interval_overlap_all", f"WITH {_ISLANDS}, {positions_sql('c_part')}, i AS (SELECT lp AS x, lp + 70 AS y FROM w WHERE lp % 50 = 0) SELECT x::BIGINT AS x, a::BIGINT AS a, b::BIGINT AS b FROM i JOIN s ON a < y AND x < b")
def _(spark, sf):
    """Intervals of 70 positions, one from every 50th: together they hold every position."""
    return _overlap(spark, sf, lambda cells: spark.range(-(-cells // 50)), 70)


def _overlap(spark, sf, ask, width):
    s = tables.load(spark, sf, "c_part", ("cnt",))
    starts, ends = codec.sequences(s.seg)
    run = following(starts.select(F.col("lp").alias("at"), F.lit(1).alias("s")).union(ends.select(F.col("end").alias("at"), F.lit(-1).alias("s"))), "at", "b", s.cube.cells + 1).where("s = 1").select(F.col("at").alias("a"), "b")
    run = run.withColumn("block", F.explode(F.expr("sequence(a div 64, (b - 1) div 64)")))
    want = ask(s.cube.cells).select((F.col("id") * 50).alias("x"), (F.col("id") * 50 + width).alias("y")).withColumn("block", F.explode(F.expr("sequence(x div 64, (y - 1) div 64)")))
    return want.join(run, "block").where("a < y and x < b").select("x", "a", "b").distinct()


@query("groupby_hash", f"SELECT segment, status, count(*)::BIGINT AS cnt, sum(price)::BIGINT AS cents, min(price)::BIGINT AS least, max(price)::BIGINT AS most, count(DISTINCT nation)::BIGINT AS nations FROM {_O} GROUP BY segment, status")
def _(spark, sf):
    return _orders(spark, sf).groupBy("segment", "status").agg(F.count("*").alias("cnt"), F.sum("price").alias("cents"), F.min("price").alias("least"), F.max("price").alias("most"), F.countDistinct("nation").alias("nations"))


@query("distinct_members", f"SELECT DISTINCT priority, status FROM {_O}")
def _(spark, sf):
    return _orders(spark, sf).select("priority", "status").distinct()


for _n, _kind in (("rollup_orders", "ROLLUP (segment, status)"), ("cube_orders", "CUBE (segment, status)"), ("grouping_sets_orders", "GROUPING SETS ((segment, status), (status))")):
    def _sets(spark, sf, kind=_kind):
        _orders(spark, sf).createOrReplaceTempView("orders_rows")
        return spark.sql(f"select coalesce(segment, 'all') as segment, coalesce(status, 'all') as status, count(*) as cnt, sum(price) as cents from orders_rows group by {kind}")
    query(_n, f"SELECT coalesce(segment, 'all') AS segment, coalesce(status, 'all') AS status, count(*)::BIGINT AS cnt, sum(price)::BIGINT AS cents FROM {_O} GROUP BY {_kind}")(_sets)


@query("win_rank", f"SELECT nation, segment, cnt, rank() OVER w AS rnk, dense_rank() OVER w AS dense, row_number() OVER (PARTITION BY nation ORDER BY cnt DESC, segment) AS rn, ntile(2) OVER (PARTITION BY nation ORDER BY cnt DESC, segment) AS half FROM (SELECT nation, segment, count(*)::BIGINT AS cnt FROM {_O} GROUP BY ALL) WINDOW w AS (PARTITION BY nation ORDER BY cnt DESC)")
def _(spark, sf):
    g = _orders(spark, sf).groupBy("nation", "segment").agg(F.count("*").alias("cnt"))
    w, u = W.partitionBy("nation").orderBy(F.desc("cnt")), W.partitionBy("nation").orderBy(F.desc("cnt"), "segment")
    return g.select("nation", "segment", "cnt", F.rank().over(w).cast("long").alias("rnk"), F.dense_rank().over(w).cast("long").alias("dense"), F.row_number().over(u).cast("long").alias("rn"), F.ntile(2).over(u).cast("long").alias("half"))


@query("win_distribution", f"SELECT nation, segment, round(percent_rank() OVER w * 1000000)::BIGINT AS pct, round(cume_dist() OVER w * 1000000)::BIGINT AS cume, first_value(cnt) OVER w AS least, nth_value(cnt, 2) OVER (PARTITION BY nation ORDER BY cnt, segment ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM (SELECT nation, segment, count(*)::BIGINT AS cnt FROM {_O} GROUP BY ALL) WINDOW w AS (PARTITION BY nation ORDER BY cnt, segment)")
def _(spark, sf):
    g = _orders(spark, sf).groupBy("nation", "segment").agg(F.count("*").alias("cnt"))
    w = W.partitionBy("nation").orderBy("cnt", "segment")
    return g.select("nation", "segment", F.round(F.percent_rank().over(w) * 1000000).cast("bigint").alias("pct"), F.round(F.cume_dist().over(w) * 1000000).cast("bigint").alias("cume"), F.first("cnt").over(w).alias("least"), F.nth_value("cnt", 2).over(w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("second"))


@query("agg_distribution", f"SELECT segment, round(quantile_cont(price, 0.5))::BIGINT AS middle, round(quantile_cont(price, 0.9))::BIGINT AS upper, arg_max(year, (price, year)) AS year_of_most, count(*) FILTER (WHERE status = 'F')::BIGINT AS closed, bool_or(status = 'P') AS any_open, list_sort(list(DISTINCT status)) AS states FROM {_O} GROUP BY segment")
def _(spark, sf):
    return _orders(spark, sf).groupBy("segment").agg(
        F.round(F.percentile("price", F.lit(0.5))).cast("bigint").alias("middle"), F.round(F.percentile("price", F.lit(0.9))).cast("bigint").alias("upper"), F.max_by("year", F.struct("price", "year")).alias("year_of_most"),
        F.count_if(F.col("status") == "F").alias("closed"), F.bool_or(F.col("status") == "P").alias("any_open"), F.sort_array(F.collect_set("status")).alias("states"))


@query("sub_exists", "SELECT s_suppkey, (SELECT max(l_quantity) FROM lineitem WHERE l_suppkey = s_suppkey)::BIGINT AS most FROM supplier WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_suppkey = s_suppkey AND l_returnflag = 'R') AND s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey <= 2)")
def _(spark, sf):
    for t in ("supplier", "lineitem", "nation"):
        tables.table(spark, sf, t).createOrReplaceTempView(f"sub_{t}")
    return spark.sql("""select s_suppkey, cast((select max(l_quantity) from sub_lineitem where l_suppkey = s_suppkey) as bigint) as most from sub_supplier
        where exists (select 1 from sub_lineitem where l_suppkey = s_suppkey and l_returnflag = 'R') and s_nationkey in (select n_nationkey from sub_nation where n_regionkey <= 2)""")


@query("win_lag_runs", f"SELECT nation, year, cnt, coalesce(cnt - lag(cnt) OVER (PARTITION BY nation ORDER BY year), 0)::BIGINT AS step FROM (SELECT nation, year, count(*)::BIGINT AS cnt FROM {_O} GROUP BY ALL)")
def _(spark, sf):
    g = _orders(spark, sf).groupBy("nation", "year").agg(F.count("*").alias("cnt"))
    return g.withColumn("step", F.coalesce(F.col("cnt") - F.lag("cnt").over(W.partitionBy("nation").orderBy("year")), F.lit(0)))


@query("win_running", f"SELECT nation, year, sum(cnt) OVER (PARTITION BY nation ORDER BY year ROWS UNBOUNDED PRECEDING)::BIGINT AS upto FROM (SELECT nation, year, count(*)::BIGINT AS cnt FROM {_O} GROUP BY ALL)")
def _(spark, sf):
    g = _orders(spark, sf).groupBy("nation", "year").agg(F.count("*").alias("cnt"))
    return g.select("nation", "year", F.sum("cnt").over(W.partitionBy("nation").orderBy("year").rowsBetween(W.unboundedPreceding, 0)).alias("upto"))


@query("win_moving_avg", f"SELECT nation, year, round(avg(cnt) OVER (PARTITION BY nation ORDER BY year RANGE BETWEEN 1 PRECEDING AND 1 FOLLOWING) * 1000)::BIGINT AS mean3 FROM (SELECT nation, year, count(*)::BIGINT AS cnt FROM {_O} GROUP BY ALL)")
def _(spark, sf):
    g = _orders(spark, sf).groupBy("nation", "year").agg(F.count("*").alias("cnt"))
    return g.select("nation", "year", F.round(F.avg("cnt").over(W.partitionBy("nation").orderBy("year").rangeBetween(-1, 1)) * 1000).cast("bigint").alias("mean3"))


@query("topk_cells", f"WITH k AS ({cells_sql('c_orders', 'cents')}) SELECT lp, v FROM k ORDER BY v DESC, lp LIMIT 20")
def _(spark, sf):
    s = tables.load(spark, sf, "c_orders", ("cents",))
    return codec.decode(s.seg, s.cube).select("lp", "v").orderBy(F.desc("v"), "lp").limit(20)


for _n, _op, _f in (("set_union", "UNION", lambda a, b: a.union(b).distinct()), ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("set_except", "EXCEPT", lambda a, b: a.subtract(b))):
    def _set(spark, sf, f=_f):
        o = tables.table(spark, sf, "orders")
        return f(o.where("o_orderstatus = 'F'").select("o_custkey"), o.where("o_orderstatus = 'O'").select("o_custkey"))
    query(_n, f"SELECT o_custkey FROM orders WHERE o_orderstatus = 'F' {_op} SELECT o_custkey FROM orders WHERE o_orderstatus = 'O'")(_set)


@query("str_axis", "SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*)::BIGINT AS cnt FROM pages GROUP BY 1")
def _(spark, sf):
    return tables.table(spark, sf, "pages").groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count("*").alias("cnt"))


@query("date_axis", "SELECT strftime(date_trunc('month', l_shipdate), '%Y-%m') AS month, count(*)::BIGINT AS cnt FROM lineitem GROUP BY 1")
def _(spark, sf):
    return tables.table(spark, sf, "lineitem").groupBy(F.date_format("l_shipdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("cnt"))


@query("json_axis", "SELECT (props->>'$.k')::BIGINT AS k, count(*)::BIGINT AS cnt FROM events GROUP BY 1")
def _(spark, sf):
    return tables.table(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").cast("bigint").alias("k")).agg(F.count("*").alias("cnt"))


@query("array_segments", f"WITH k AS ({cells_sql('c_events', 'cnt')}) SELECT (lp // 4096)::BIGINT AS part, count(*)::BIGINT AS n, sum(v)::BIGINT AS total FROM k GROUP BY 1")
def _(spark, sf):
    s = tables.load(spark, sf, "c_events")
    return codec.decode(s.seg, s.cube).groupBy(F.expr("lp div 4096").alias("part")).agg(F.count("*").alias("n"), F.sum("v").alias("total"))


@query("pivot_crosstab", f"SELECT segment, count(*) FILTER (WHERE status = 'F')::BIGINT AS F, count(*) FILTER (WHERE status = 'O')::BIGINT AS O, count(*) FILTER (WHERE status = 'P')::BIGINT AS P FROM {_O} GROUP BY segment")
def _(spark, sf):
    out = _orders(spark, sf).groupBy("segment").pivot("status", ["F", "O", "P"]).agg(F.count(F.lit(1)))
    return out.select("segment", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("F", "O", "P")])


# --- streams ------------------------------------------------------------------------------------

query("stream_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS window_start, event_type AS key, count(*)::BIGINT AS cnt FROM events GROUP BY 1, 2")(stream.tumbling)
query("stream_dedup", SQL["stream_tumbling"])(stream.deduplicated)
query("stream_sliding", "SELECT strftime(date_trunc('day', ts) - to_days(i::INTEGER), '%Y-%m-%d %H:%M:%S') AS window_start, event_type AS key, count(*)::BIGINT AS cnt FROM events, range(0, 2) t(i) GROUP BY 1, 2")(stream.sliding)
query("stream_session", """WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS s FROM events),
    g AS (SELECT user_id, ts, sum(s) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM e)
    SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS window_start, user_id::VARCHAR AS key, count(*)::BIGINT AS cnt FROM g GROUP BY user_id, g""")(stream.session)


@query("stream_load", f"SELECT x0 AS kind, x1 AS user, x2::INTEGER AS day, x3::INTEGER AS hour, cnt FROM ({ROWS['c_events']})")
def _(spark, sf):
    return stream.streamed_cells(spark, sf)


query("stream_open_segments", SQL["stream_load"])(stream.open_segments)


@query("stream_late", "WITH e AS (SELECT ts, event_type, max(ts) OVER (ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS seen FROM events) SELECT event_type AS key, count(*) FILTER (WHERE seen - ts > INTERVAL 1 DAY)::BIGINT AS late, count(*) FILTER (WHERE seen - ts <= INTERVAL 1 DAY)::BIGINT AS in_time FROM e GROUP BY 1")
def _(spark, sf):
    e = tables.table(spark, sf, "events").withColumn("at", F.col("ts").cast("timestamp"))
    n = e.agg(F.max("event_id")).first()[0] or 0
    cut = ranged(e, "event_id", n + 1, 256)
    edge = cut.groupBy("range_no").agg(F.max("at").alias("edge")).withColumn("before", F.max("edge").over(W.orderBy("range_no").rowsBetween(W.unboundedPreceding, -1))).drop("edge")
    seen = F.greatest(F.max("at").over(W.partitionBy("range_no").orderBy("event_id").rowsBetween(W.unboundedPreceding, 0)), "before")
    behind = F.col("seen").cast("double") - F.col("at").cast("double")
    late = cut.join(edge, "range_no").withColumn("seen", seen).withColumn("late", behind > 86400)
    return late.groupBy(F.col("event_type").alias("key")).agg(F.sum(F.col("late").cast("int")).cast("bigint").alias("late"), F.sum((~F.col("late")).cast("int")).cast("bigint").alias("in_time"))
