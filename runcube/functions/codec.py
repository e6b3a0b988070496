"""Run-length codec: segments that hold their items and their slice of the header.

``constant`` mode keeps each cell that differs from one constant; a run is a
stretch of kept cells. ``rle`` mode keeps one item for each stretch of equal
values; stretches of the constant are left out. A segment with nothing to keep
is not stored. Null is a value like any other and compared null-safely.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runcube.functions.prefix import following, running
from runcube.model import Cube

RUN = pa.list_(pa.struct([("lp", pa.int64()), ("phys", pa.int32()), ("len", pa.int32())]))
ARROW = {"bigint": pa.int64(), "double": pa.float64(), "int": pa.int32()}


def _constant(cube: Cube) -> Column:
    return F.lit(cube.constant).cast(cube.value_type)


def kept(cells: DataFrame, cube: Cube) -> DataFrame:
    return cells.where(~F.col("v").eqNullSafe(_constant(cube)))


def with_frequent_constant(cells: DataFrame, cube: Cube) -> Cube:
    """The cube with its most frequent value as constant; cells without a row count for the present constant."""
    there = cells.groupBy("v").agg(F.count("*").alias("n")).orderBy(F.desc("n"), F.col("v").asc_nulls_last()).first()
    if there is None:
        return cube
    own = cells.agg(F.count("*").alias("all"), F.coalesce(F.sum(F.col("v").eqNullSafe(_constant(cube)).cast("long")), F.lit(0)).alias("same")).first()
    missing = cube.cells * len(cube.measures) - own["all"] + own["same"]
    return cube if missing >= there["n"] else replace(cube, constant=there["v"])


def with_segments(cells: DataFrame, cube: Cube) -> DataFrame:
    return cells.withColumn("seg", F.call_function("div", F.col("lp"), F.lit(cube.seg_cells).cast("bigint")))


def compress(cells: DataFrame, cube: Cube) -> DataFrame:
    """(measure, lp, v) with one row for each cell at most to segments, inside generated code.

    Rows are grouped by segment, so a group has at most ``seg_cells`` rows.
    """
    cube.check()
    if "measure" not in cells.columns:
        cells = cells.withColumn("measure", F.lit(cube.measures[0]))
    own = with_segments(kept(cells.withColumn("v", F.col("v").cast(cube.value_type)), cube), cube)
    packed = own.groupBy("measure", "seg").agg(F.sort_array(F.collect_list(F.struct("lp", "v"))).alias("c"))
    return _pack(packed, cube)


def _pack(packed: DataFrame, cube: Cube) -> DataFrame:
    apart = "c[i].lp <> c[i - 1].lp + 1" + (" or not (c[i].v <=> c[i - 1].v)" if cube.mode == "rle" else "")
    out = packed.withColumn("s", F.expr(f"filter(sequence(0, size(c) - 1), i -> if(i = 0, true, {apart}))"))
    length = "int(coalesce(get(s, j + 1), size(c)) - x)"
    if cube.mode == "constant":
        runs, vals = f"transform(s, (x, j) -> struct(c[x].lp as lp, int(x) as phys, {length} as len))", "transform(c, x -> x.v)"
    else:
        runs, vals = f"transform(s, (x, j) -> struct(c[x].lp as lp, int(j) as phys, {length} as len))", "transform(s, x -> c[x].v)"
    return out.select(
        "measure", "seg", F.expr("c[0].lp").alias("lp_lo"), F.expr("c[size(c) - 1].lp").alias("lp_hi"),
        F.expr(f"size({vals})").alias("n"), F.expr(runs).alias("runs"), F.expr(vals).alias("vals"))


def decode(seg: DataFrame, cube: Cube, fill: bool = False) -> DataFrame:
    """(measure, lp, v) of the kept cells, or of all cells."""
    run = seg.select("measure", "vals", F.inline("runs"))
    if cube.mode == "constant":
        out = run.select("measure", "lp", F.posexplode(F.expr("slice(vals, phys + 1, len)")).alias("pos", "v")).select("measure", (F.col("lp") + F.col("pos")).alias("lp"), "v")
    else:
        out = run.select("measure", "lp", F.expr("vals[phys]").alias("v"), F.explode(F.expr("sequence(0, len - 1)")).alias("pos")).select("measure", (F.col("lp") + F.col("pos")).alias("lp"), "v")
    if not fill:
        return out
    spark = seg.sparkSession
    names = F.explode(F.array(*[F.lit(m) for m in cube.measures])).alias("measure")
    every = spark.range(cube.cells).select(F.col("id").alias("lp"), names)
    found = out.withColumn("there", F.lit(True))
    return every.join(found, ["measure", "lp"], "left").select("measure", "lp", F.when(F.col("there"), F.col("v")).otherwise(_constant(cube)).alias("v"))


def items(seg: DataFrame, cube: Cube) -> DataFrame:
    """(measure, lp, len, v): stored items; in constant mode each is one cell."""
    if cube.mode == "constant":
        return decode(seg, cube).select("measure", "lp", F.lit(1).cast("int").alias("len"), "v")
    return seg.select("measure", "vals", F.inline("runs")).select("measure", "lp", "len", F.expr("vals[phys]").alias("v"))


def offsets(seg: DataFrame, cube: Cube) -> DataFrame:
    """(measure, seg, phys_lo): where a segment's items begin in the stored file."""
    space = -(-cube.cells // cube.seg_cells)
    out = running(seg.select("measure", "seg", "n"), "seg", {"upto": "n"}, space, group=("measure",))
    return out.select("measure", "seg", (F.col("upto") - F.col("n")).alias("phys_lo"))


def backward_map(seg: DataFrame, cube: Cube) -> DataFrame:
    """(measure, phys, lp, v): stored place to position; in rle mode the position where the item's run begins."""
    run = seg.join(offsets(seg, cube), ["measure", "seg"]).select("measure", "phys_lo", "vals", F.inline("runs"))
    if cube.mode == "rle":
        return run.select("measure", (F.col("phys_lo") + F.col("phys")).alias("phys"), "lp", F.expr("vals[phys]").alias("v"))
    return run.select("measure", "phys_lo", "lp", "phys", F.posexplode(F.expr("slice(vals, phys + 1, len)")).alias("pos", "v")).select(
        "measure", (F.col("phys_lo") + F.col("phys") + F.col("pos")).alias("phys"), (F.col("lp") + F.col("pos")).alias("lp"), "v")


def forward_map(seg: DataFrame, cube: Cube, wanted: DataFrame) -> DataFrame:
    """(measure, lp, phys, v) for each wanted ``lp``; phys is null for a removed cell, v then the constant.

    One equi-join on the segment number; the run is found by halving inside the row.
    """
    spans = seg.join(offsets(seg, cube), ["measure", "seg"]).select("measure", "seg", "phys_lo", "runs", "vals")
    names = F.explode(F.array(*[F.lit(m) for m in cube.measures])).alias("measure")
    ask = with_segments(wanted.select("lp", names), cube)
    halve = "aggregate(sequence(1, 31), named_struct('a', 0, 'b', size(runs)), (s, k) -> if(s.a >= s.b, s, if(runs[(s.a + s.b) div 2].lp <= lp, named_struct('a', int((s.a + s.b) div 2 + 1), 'b', s.b), named_struct('a', s.a, 'b', int((s.a + s.b) div 2)))), s -> s.a - 1)"
    out = ask.join(spans, ["measure", "seg"], "left").withColumn("r", F.expr(f"if(runs is null, -1, {halve})"))
    out = out.withColumn("run", F.expr("if(r < 0, null, runs[r])"))
    hit = F.expr("run is not null and lp < run.lp + run.len")
    place = F.expr("int(run.phys + lp - run.lp)") if cube.mode == "constant" else F.expr("run.phys")
    out = out.withColumn("at", F.when(hit, place))
    return out.select("measure", "lp", (F.col("phys_lo") + F.col("at")).alias("phys"), F.when(F.col("at").isNotNull(), F.expr("vals[at]")).otherwise(_constant(cube)).alias("v"))


def sequences(seg: DataFrame) -> DataFrame:
    """(measure, lp, end, items): longest stretches of kept cells, joined across segments by equal ends and starts."""
    run = seg.select("measure", F.inline("runs")).select("measure", "lp", (F.col("lp") + F.col("len")).alias("end"))
    # Neighbouring runs of one segment can touch in rle mode; joining by position covers that and segment bounds alike.
    starts = run.join(run.select("measure", F.col("end").alias("lp")), ["measure", "lp"], "left_anti").select("measure", "lp")
    ends = run.join(run.select("measure", F.col("lp").alias("end")), ["measure", "end"], "left_anti").select("measure", F.col("end"))
    return starts, ends


def header_pairs(seg: DataFrame, cube: Cube) -> DataFrame:
    """(measure, pair_no, u_cum, c_cum): kept and removed cells counted up to the end of each pair of stretches."""
    starts, ends = sequences(seg)
    space = cube.cells + 1
    marks = starts.select("measure", F.col("lp").alias("at"), F.lit(1).alias("s")).union(ends.select("measure", F.col("end").alias("at"), F.lit(-1).alias("s")))
    # Starts and ends alternate: each end follows its own start.
    marks = following(marks, "at", "next_at", space, group=("measure",))
    kept_len = F.when(F.col("s") == 1, F.col("next_at") - F.col("at")).otherwise(0)
    gone_len = F.when(F.col("s") == -1, F.coalesce("next_at", F.lit(cube.cells)) - F.col("at")).otherwise(0)
    marks = marks.select("measure", "at", "s", kept_len.alias("u"), gone_len.alias("c"), F.when(F.col("s") == -1, 1).otherwise(0).alias("one"))
    lead = marks.groupBy("measure").agg(F.min("at").alias("lead"))
    out = running(marks, "at", {"u_cum": "u", "c_cum": "c", "no": "one"}, space, group=("measure",)).join(lead, "measure")
    first = (F.col("lead") > 0).cast("bigint")
    pairs = out.where("s = -1").select("measure", (F.col("no") - 1 + first).alias("pair_no"), "u_cum", (F.col("c_cum") + F.col("lead")).alias("c_cum"))
    leading = lead.where("lead > 0").select("measure", F.lit(0).cast("bigint").alias("pair_no"), F.lit(0).cast("bigint").alias("u_cum"), F.col("lead").alias("c_cum"))
    return pairs.union(leading)


def value_runs(seg: DataFrame, cube: Cube) -> DataFrame:
    """(measure, lp_start, run_len, v): stretches of equal stored values, joined across segments."""
    run = items(seg, cube).select("measure", "lp", (F.col("lp") + F.col("len")).alias("end"), "v")
    same = F.col("a.v").eqNullSafe(F.col("b.v")) & (F.col("a.measure") == F.col("b.measure")) & (F.col("a.lp") == F.col("b.end"))
    starts = run.alias("a").join(run.alias("b"), same, "left_anti")
    marked = run.join(starts.select("measure", "lp", F.lit(1).alias("s")), ["measure", "lp"], "left").withColumn("s", F.coalesce("s", F.lit(0)))
    numbered = running(marked, "lp", {"no": "s"}, cube.cells, group=("measure",))
    return numbered.groupBy("measure", "no").agg(F.min("lp").alias("lp_start"), F.max("end").alias("end"), F.first("v").alias("v")).select(
        "measure", (F.col("no") - 1).alias("run_no"), "lp_start", (F.col("end") - F.col("lp_start")).alias("run_len"), "v")


def stats(seg: DataFrame, cube: Cube) -> DataFrame:
    """Per measure: stored items, runs, kept cells, cells, and the ratio of stored to logical size."""
    return seg.groupBy("measure").agg(
        F.sum("n").cast("bigint").alias("items"), F.sum(F.size("runs")).cast("bigint").alias("runs"),
        F.sum(F.expr("aggregate(runs, 0L, (s, r) -> s + r.len)")).cast("bigint").alias("kept")).withColumn("cells", F.lit(cube.cells).cast("bigint")).withColumn(
        "stored_ratio", F.round((F.col("items") + 2 * F.col("runs")) / F.col("cells"), 6))


# Arrow side: what the movers in operators/transpose.py work with.

def unpack(batch: pa.RecordBatch, mode: str):
    """(measure, lp, len, v) arrays of each segment row of a batch; v may be a masked array."""
    runs, vals, measure = batch.column("runs"), batch.column("vals"), batch.column("measure").to_pylist()
    fields = runs.flatten()
    lp, phys, length = (fields.field(k).to_numpy() for k in range(3))
    flat = vals.flatten()
    values = np.ma.array(flat.fill_null(0).to_numpy(zero_copy_only=False), mask=flat.is_null().to_numpy(zero_copy_only=False)) if flat.null_count else flat.to_numpy()
    r0, v0 = np.r_[0, np.cumsum(runs.value_lengths().to_numpy())], np.r_[0, np.cumsum(vals.value_lengths().to_numpy())]
    for i, m in enumerate(measure):
        a, b = r0[i], r0[i + 1]
        own = values[v0[i]:v0[i + 1]]
        if mode == "constant":
            n = length[a:b]
            at = np.repeat(lp[a:b] - phys[a:b], n) + np.arange(len(own))
            yield m, at, np.ones(len(own), np.int64), own
        else:
            yield m, lp[a:b].astype(np.int64), length[a:b].astype(np.int64), own[phys[a:b]]


def _differs(v) -> np.ndarray:
    """Where a value differs from the one before: nulls equal nulls, NaN equals NaN."""
    if isinstance(v, np.ma.MaskedArray):
        mask, data = np.ma.getmaskarray(v), v.data
        return (mask[1:] != mask[:-1]) | (~mask[1:] & (data[1:] != data[:-1]))
    out = v[1:] != v[:-1]
    return out & ~((v[1:] != v[1:]) & (v[:-1] != v[:-1])) if v.dtype.kind == "f" else out


def pack(parts, cube: Cube) -> pa.RecordBatch:
    """Segment rows from (measure, tag, len, v) with ascending tags inside the cube of the result.

    A part may span several segments; a segment lies in one part.
    """
    rows = {k: [] for k in ("measure", "seg", "lo", "hi", "n", "rl", "rp", "rn", "rc", "vals")}
    width = cube.seg_cells
    for measure, tag, length, v in parts:
        if not len(tag):
            continue
        if cube.mode == "rle":
            tag, length, v = split(tag, length, v, width)
        seg = tag // width
        cut = np.flatnonzero(np.r_[True, seg[1:] != seg[:-1]])
        new = np.r_[True, (tag[1:] != tag[:-1] + length[:-1]) | (seg[1:] != seg[:-1])]
        if cube.mode == "rle":
            new[1:] |= _differs(v)
        for a, b in zip(cut, np.r_[cut[1:], len(tag)]):
            first = np.flatnonzero(new[a:b])
            after = np.r_[first[1:], b - a]
            t, n, w = tag[a:b], length[a:b], v[a:b]
            total = np.r_[0, np.cumsum(n)]
            rows["measure"].append(measure)
            rows["seg"].append(int(seg[a]))
            rows["lo"].append(int(t[0]))
            rows["hi"].append(int(t[-1] + n[-1] - 1))
            rows["rl"].append(t[first])
            rows["rn"].append(total[after] - total[first])
            rows["rc"].append(len(first))
            rows["rp"].append(first if cube.mode == "constant" else np.arange(len(first)))
            rows["vals"].append(w if cube.mode == "constant" else w[first])
            rows["n"].append(len(rows["vals"][-1]))
    def flat(k, t):
        return np.concatenate([np.empty(0, t), *rows[k]]).astype(t)
    run_ends = np.r_[0, np.cumsum(rows["rc"])].astype(np.int32) if rows["rc"] else np.zeros(1, np.int32)
    val_ends = np.r_[0, np.cumsum(rows["n"])].astype(np.int32) if rows["n"] else np.zeros(1, np.int32)
    fields = pa.StructArray.from_arrays([pa.array(flat("rl", np.int64)), pa.array(flat("rp", np.int32)), pa.array(flat("rn", np.int32))], fields=[RUN.value_type.field(i) for i in range(3)])
    kind = ARROW[cube.value_type]
    some = np.ma.concatenate(rows["vals"]) if rows["vals"] else np.empty(0)
    vals = pa.array(np.ma.getdata(some), mask=np.ma.getmaskarray(some)).cast(kind) if isinstance(some, np.ma.MaskedArray) else pa.array(some).cast(kind)
    return pa.RecordBatch.from_arrays(
        [pa.array(rows["measure"], pa.string()), *(pa.array(rows[k], pa.int64()) for k in ("seg", "lo", "hi")), pa.array(rows["n"], pa.int32()),
         pa.ListArray.from_arrays(pa.array(run_ends), fields), pa.ListArray.from_arrays(pa.array(val_ends), vals)],
        names=["measure", "seg", "lp_lo", "lp_hi", "n", "runs", "vals"])


def split(lp: np.ndarray, length: np.ndarray, v, width: int):
    """Cut stretches at multiples of ``width``."""
    pieces = (lp + length - 1) // width - lp // width + 1
    if not len(lp) or pieces.max() == 1:
        return lp, length, v
    at = np.repeat(np.arange(len(lp)), pieces)
    k = np.arange(len(at)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    start = np.maximum(lp[at], (lp[at] // width + k) * width)
    end = np.minimum(lp[at] + length[at], (lp[at] // width + k + 1) * width)
    return start, end - start, v[at]
