"""Four transpositions of stored cubes, and a fifth through a plain hash aggregate.

Each takes segments and gives the segments of the permuted cube, equal whichever
method made them. Items stay compressed on the way: in constant mode removed
cells are never touched; in rle mode a stretch is cut where the common suffix of
both orders ends and each fragment moves as a whole.
"""

from __future__ import annotations

from math import lcm

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from runcube.functions import codec, linear
from runcube.functions.prefix import running
from runcube.model import Cube, Env
from runcube.plans import chooser, request, runs
from runcube.session import Scratch

METHODS = ("sort", "slab", "merge", "bucket")
#: Cells of the output segments that a group of slices makes together.
GROUP_CELLS = 1 << 18


def target_cube(cube: Cube, order: tuple[int, ...]) -> Cube:
    return cube.permuted(order).check()


def _fragments(lp, length, v, cube: Cube, order: tuple[int, ...]):
    """Stored items as (tag, len, v): each stays in one stretch of the new space."""
    if cube.mode == "rle":
        lp, length, v = codec.split(lp, length, v, request.unit(cube.cards, order))
    return linear.tag_np(lp, cube.cards, order), length, v


def _values(v, kind: str) -> pa.Array:
    return _typed(v, codec.ARROW[kind])


def _from_arrow(a: pa.Array):
    a = a.combine_chunks() if isinstance(a, pa.ChunkedArray) else a
    if a.null_count:
        return np.ma.array(a.fill_null(0).to_numpy(zero_copy_only=False), mask=a.is_null().to_numpy(zero_copy_only=False))
    return a.to_numpy(zero_copy_only=False)


def _join(values: list):
    return np.ma.concatenate(values) if any(isinstance(v, np.ma.MaskedArray) for v in values) else np.concatenate(values)


class _Slices:
    """Slices of sorted arrays as rows: (measure, whole-number columns, tag, len, v), made without a step for each slice."""

    def __init__(self, names: tuple[str, ...], value_type: str):
        self.names, self.value_type, self.rows = names, value_type, []

    @property
    def schema(self) -> str:
        return f"measure string, {', '.join(f'{n} long' for n in self.names)}, tag array<long>, len array<long>, v array<{self.value_type}>"

    def add(self, measure: str, keys: list[np.ndarray], tag: np.ndarray, length: np.ndarray, v) -> None:
        """A slice is a stretch of rows that agree in all keys; the rows lie in the order of the keys."""
        if not len(tag):
            return
        new = np.r_[True, np.zeros(len(tag) - 1, bool)]
        for k in keys:
            new[1:] |= k[1:] != k[:-1]
        cut = np.flatnonzero(new)
        self.rows.append(([measure] * len(cut), [k[cut] for k in keys], np.diff(np.r_[cut, len(tag)]), tag, length, v))

    def batches(self):
        if not self.rows:
            return
        names, keys, sizes, tags, lengths, values = zip(*self.rows)
        self.rows = []
        ends = pa.array(np.r_[0, np.cumsum(np.concatenate(sizes))].astype(np.int32))
        lists = [pa.ListArray.from_arrays(ends, x) for x in (
            pa.array(np.concatenate(tags), pa.int64()), pa.array(np.concatenate(lengths), pa.int64()), _values(_join(list(values)), self.value_type))]
        whole = [pa.array(np.concatenate([k[i] for k in keys]), pa.int64()) for i in range(len(self.names))]
        yield pa.RecordBatch.from_arrays([pa.array(sum(names, []), pa.string()), *whole, *lists], names=["measure", *self.names, "tag", "len", "v"])


def _lists(t: pa.Table):
    """(offsets, tag, len, v) of the rows of slices; the arrays hold all of them in a row."""
    columns = [t[k].combine_chunks() for k in ("tag", "len", "v")]
    size = columns[0].value_lengths().to_numpy()
    tag, length, v = (c.flatten() for c in columns)
    return np.r_[0, np.cumsum(size)], tag.to_numpy(), length.to_numpy(), _from_arrow(v)


def _ordered(batch: pa.RecordBatch, mode: str):
    """(measure, lp, len, v) of a batch's segments, those of one measure together and in the order of positions."""
    own: dict[str, list] = {}
    for m, *rest in codec.unpack(batch, mode):
        own.setdefault(m, []).append(rest)
    for m, parts in own.items():
        parts = sorted((x for x in parts if len(x[0])), key=lambda x: int(x[0][0]))
        if parts:
            yield m, np.concatenate([x[0] for x in parts]), np.concatenate([x[1] for x in parts]), _join([x[2] for x in parts])


def fragments(seg: DataFrame, cube: Cube, order: tuple[int, ...]) -> DataFrame:
    """(measure, tag, len, v) inside generated code."""
    out = codec.items(seg, cube)
    if cube.mode == "rle":
        unit = request.unit(cube.cards, order)
        out = out.withColumn("k", F.explode(F.expr(f"sequence(lp div {unit}L, (lp + len - 1) div {unit}L)")))
        start, end = F.greatest("lp", F.col("k") * F.lit(unit)), F.least(F.col("lp") + F.col("len"), (F.col("k") + 1) * F.lit(unit))
        out = out.select("measure", start.alias("lp"), (end - start).alias("len"), "v")
    return out.select("measure", linear.tag(F.col("lp"), cube.cards, order).alias("tag"), F.col("len").cast("bigint").alias("len"), "v")


def tag_sort(seg: DataFrame, cube: Cube, order: tuple[int, ...], env: Env | None = None, fan_in: int | None = None, scratch=None, log: dict | None = None) -> tuple[DataFrame, Cube]:
    """Tag every item, range-partition by new segment, sort inside the partition, encode.

    fan_in: sort blocks of stored items as they lie in the source, then merge so
    many of them a round until one run is left, each round written to
    ``scratch``; for studying the cost model only, since a run must fit a task.
    """
    new = target_cube(cube, order)
    if fan_in:
        return _by_rounds(_blocks(seg, cube, order, (env or Env()).block, log), new, fan_in, scratch or Scratch(seg.sparkSession, "rounds"), log), new
    tagged = codec.with_segments(fragments(seg, cube, order).withColumn("lp", F.col("tag")), new).drop("lp")
    sorted_ = tagged.repartitionByRange("measure", "seg").sortWithinPartitions("measure", "tag")
    return _encode_sorted(sorted_, new), new


def _encode_sorted(sorted_: DataFrame, new: Cube) -> DataFrame:
    """Encode rows that come in (measure, tag) order, all rows of a segment in one partition."""

    def run(batches):
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            if not held.num_rows:
                continue
            starts = np.r_[0, np.flatnonzero(_changes(held)) + 1]
            cut = int(starts[-1])  # the last segment may go on in the next batch
            if cut:
                yield codec.pack(_parts(held.slice(0, cut)), new)
                held = held.slice(cut)
        if held is not None and held.num_rows:
            yield codec.pack(_parts(held), new)

    return sorted_.select("measure", "seg", "tag", "len", "v").mapInArrow(run, new.schema)


def _changes(t: pa.Table, segments: bool = True) -> np.ndarray:
    """Where a row's measure, or its segment if asked for, differs from that of the row before."""
    name = t["measure"].combine_chunks().dictionary_encode()
    code = (name.combine_chunks() if isinstance(name, pa.ChunkedArray) else name).indices.to_numpy()
    out = code[1:] != code[:-1]
    if segments:
        seg = t["seg"].to_numpy()
        out |= seg[1:] != seg[:-1]
    return out


def _parts(t: pa.Table):
    tag, length, v = t["tag"].to_numpy(), t["len"].to_numpy(), _from_arrow(t["v"])
    cut = np.r_[0, np.flatnonzero(_changes(t, False)) + 1, len(tag)]
    for a, b in zip(cut[:-1].tolist(), cut[1:].tolist()):
        yield t["measure"][a].as_py(), tag[a:b], length[a:b], v[a:b]


def _blocks(seg: DataFrame, cube: Cube, order: tuple[int, ...], block: int, log: dict | None) -> DataFrame:
    """Blocks of ``block`` stored items, in the order they have in the source, each sorted by tag: rows (measure, run_id, tag, len, v)."""
    out = _Slices(("run_id",), cube.value_type)
    held = codec.items(seg, cube)
    if cube.mode == "rle":
        held = _cut(held, request.unit(cube.cards, order))
    placed = running(held.withColumn("one", F.lit(1)), "lp", {"no": "one"}, cube.cells, group=("measure",))
    placed = placed.select("measure", F.call_function("div", F.col("no") - 1, F.lit(block).cast("bigint")).alias("run_id"), "lp", F.col("len").cast("bigint").alias("len"), "v")

    def one(t: pa.Table) -> pa.Table:
        tag = linear.tag_np(t["lp"].to_numpy(), cube.cards, order)
        by = np.argsort(tag, kind="stable")
        own = _Slices(("run_id",), cube.value_type)
        own.add(t["measure"][0].as_py(), [t["run_id"].to_numpy()], tag[by], t["len"].to_numpy()[by], _from_arrow(t["v"])[by])
        return pa.Table.from_batches(list(own.batches()))

    if log is not None:
        log |= {"items": held.count()}
    return placed.groupBy("measure", "run_id").applyInArrow(one, out.schema)


def _by_rounds(made: DataFrame, new: Cube, fan: int, scratch, log: dict | None) -> DataFrame:
    """Merge ``fan`` neighbouring runs of (measure, run_id, tag, len, v) a round until one is left, and encode it.
    What is logged is counted while it is done: runs before the first round, rounds, and merges."""
    if fan < 2:
        raise ValueError("merging needs at least two buffers")
    schema = made.schema
    made = made.groupBy("measure", "run_id").applyInArrow(_merged, schema)  # slices of one run become one
    now, rounds, merges = scratch.write(made, "round0"), 0, 0
    first = now.count()
    while (left := now.agg(F.max("run_id"), F.count("*")).first())[0]:
        now = now.withColumn("run_id", F.call_function("div", F.col("run_id"), F.lit(fan).cast("bigint")))
        rounds += 1
        now = scratch.write(now.groupBy("measure", "run_id").applyInArrow(_merged, schema), f"round{rounds}")
        merges += left[1] - now.count()
    if log is not None:
        log |= {"blocks": first, "runs": first, "rounds": rounds, "merges": merges}
    flat = now.select("measure", F.inline(F.arrays_zip("tag", "len", "v")))
    return _gather(flat, new)


def _merged(t: pa.Table) -> pa.Table:
    ends, tag, length, v = _lists(t)
    parts = [(tag[a:b], length[a:b], v[a:b]) for a, b in zip(ends[:-1], ends[1:])]
    tag, length, v = merge_sorted(parts)
    kind = t.schema.field("v").type.value_type
    lists = [pa.ListArray.from_arrays(pa.array([0, len(tag)], pa.int32()), x) for x in (pa.array(tag, pa.int64()), pa.array(length, pa.int64()), _typed(v, kind))]
    return pa.table([pa.array([t["measure"][0].as_py()], pa.string()), pa.array([t["run_id"][0].as_py()], pa.int64()), *lists], names=["measure", "run_id", "tag", "len", "v"])


def _typed(v, kind: pa.DataType) -> pa.Array:
    return (pa.array(np.ma.getdata(v), mask=np.ma.getmaskarray(v)) if isinstance(v, np.ma.MaskedArray) else pa.array(v)).cast(kind)


def tag_sort_hashed(seg: DataFrame, cube: Cube, order: tuple[int, ...]) -> tuple[DataFrame, Cube]:
    """The same by a hash aggregate on the new segment: no sampling, no Python; constant mode."""
    new = target_cube(cube, order)
    cells = codec.decode(seg, cube).select("measure", linear.tag(F.col("lp"), cube.cards, order).alias("lp"), "v")
    return codec.compress(cells, new), new


def aligned(cube: Cube, order: tuple[int, ...]) -> bool:
    """Do segments hold whole slabs before and after?"""
    return request.aligned(cube, order)


def slab_scatter(seg: DataFrame, cube: Cube, order: tuple[int, ...], env: Env | None = None) -> tuple[DataFrame, Cube]:
    """Put each item of a slab at its tag in a dense buffer and read the buffer off in order.

    Axes right of the last moved one stay as they are: the buffer has one place
    for each block of their cells, which keeps its inner order. Segments that hold
    whole slabs are rewritten one by one, without a shuffle. Else items are grouped
    by the least stretch that is whole slabs and whole new segments, which gives
    finished segments after one shuffle, if that many places fit the environment's
    room; else by slab, and gathered. A slab's buffer must fit the room of an
    environment that is given; without one, a larger slab is filled by stretches
    of its own places, each with a buffer.
    """
    new = target_cube(cube, order)
    size, block = request.slab(cube.cards, order)[1], request.unit(cube.cards, order)
    room = (env or Env(memory=1 << 24)).room
    if size // block > room:
        if env is not None:
            raise MemoryError(f"a slab of {size // block} places does not fit")
        return _scatter_stretches(seg, cube, order, new), new

    def scatter(lp, length, v, base: int, cells: int):
        """Through a buffer of places; those of the stretch of cells from ``base``."""
        tag, length, v = _fragments(lp, length, v, cube, order)
        old, to = tag - base, (tag - base) // block
        first = np.flatnonzero(np.r_[True, to[1:] != to[:-1]]) if len(old) else np.empty(0, np.int64)
        many = np.diff(np.r_[first, len(old)])
        begins, holds = np.zeros(-(-cells // block), np.int64), np.zeros(-(-cells // block), np.int64)
        begins[to[first]], holds[to[first]] = first, many
        full = np.flatnonzero(holds)
        begins, holds = begins[full], holds[full]
        at = np.repeat(begins - np.cumsum(holds) + holds, holds) + np.arange(len(old))
        return tag[at], length[at], v[at]

    if aligned(cube, order):
        width = cube.seg_cells

        def run(batches):
            for b in batches:
                yield codec.pack(((m, *scatter(lp, n, v, int(lp[0]) // width * width, width)) for m, lp, n, v in codec.unpack(b, cube.mode)), new)

        return seg.select("measure", "runs", "vals").mapInArrow(run, new.schema), new

    whole = min(lcm(size, new.seg_cells), max(cube.cells, 1))
    once = whole // block <= room and whole <= (1 << 24)
    stretch = whole if once else size
    part = codec.items(seg, cube)
    if cube.mode == "rle":
        part = _cut(part, stretch)
    part = part.withColumn("slab", F.call_function("div", F.col("lp"), F.lit(stretch).cast("bigint")))

    def scattered(t: pa.Table):
        lp = t["lp"].to_numpy()
        by = np.argsort(lp, kind="stable")  # a shuffle brings them in any order
        lp, n, v = lp[by], t["len"].to_numpy().astype(np.int64)[by], _from_arrow(t["v"])[by]
        return t["measure"][0].as_py(), *scatter(lp, n, v, int(lp[0]) // stretch * stretch, stretch)

    if once:
        return part.groupBy("measure", "slab").applyInArrow(lambda t: pa.Table.from_batches([codec.pack([scattered(t)], new)]), new.schema), new

    def one(t: pa.Table) -> pa.Table:
        name, *rest = scattered(t)
        cuts = codec.split(*rest, new.seg_cells) if cube.mode == "rle" else rest
        return pa.table({"measure": pa.array([name] * len(cuts[0]), pa.string()), "tag": pa.array(cuts[0], pa.int64()), "len": pa.array(cuts[1], pa.int64()), "v": _values(cuts[2], cube.value_type)})

    done = part.groupBy("measure", "slab").applyInArrow(one, f"measure string, tag long, len long, v {cube.value_type}")
    return _gather(done, new), new


def _scatter_stretches(seg: DataFrame, cube: Cube, order: tuple[int, ...], new: Cube) -> DataFrame:
    """Slabs beyond the room: a buffer has one place for each cell of a stretch of whole new segments.

    Stretches come one after the other and use one buffer in turn; what is read
    off goes from its least filled place to its greatest, so one with few items
    costs little.
    """
    span = _group_span(new)
    part = fragments(seg, cube, order)
    if cube.mode == "rle":
        part = _cut(part.withColumnRenamed("tag", "lp"), span).withColumnRenamed("lp", "tag")
    part = part.select("measure", F.call_function("div", F.col("tag"), F.lit(span).cast("bigint")).alias("seg"), "tag", F.col("len").cast("bigint").alias("len"), "v")

    def filled(t: pa.Table, place: np.ndarray) -> pa.RecordBatch:
        """Segments of whole stretches."""
        at = t["tag"].to_numpy() % span
        cut, by = np.r_[0, np.flatnonzero(_changes(t)) + 1, len(at)].tolist(), []
        for a, b in zip(cut[:-1], cut[1:]):
            own = at[a:b]
            place[own] = np.arange(a, b)
            here = place[own.min():own.max() + 1]
            by.append(here[here >= 0])
            here[:] = -1
        return codec.pack(_parts(t.take(pa.array(np.concatenate(by)))), new)

    def run(batches):
        place, held = np.full(span, -1), None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            if not held.num_rows:
                continue
            ends = np.flatnonzero(_changes(held))
            if len(ends):  # the last stretch may go on in the next batch
                cut = int(ends[-1]) + 1
                yield filled(held.slice(0, cut), place)
                held = held.slice(cut)
        if held is not None and held.num_rows:
            yield filled(held, place)

    return part.repartition("measure", "seg").sortWithinPartitions("measure", "seg").mapInArrow(run, new.schema)


def _cut(part: DataFrame, width: int) -> DataFrame:
    k = part.withColumn("k", F.explode(F.expr(f"sequence(lp div {width}L, (lp + len - 1) div {width}L)")))
    start, end = F.greatest("lp", F.col("k") * F.lit(width)), F.least(F.col("lp") + F.col("len"), (F.col("k") + 1) * F.lit(width))
    return k.select("measure", start.alias("lp"), (end - start).cast("int").alias("len"), "v")


def _gather(rows: DataFrame, new: Cube) -> DataFrame:
    """Encode (measure, tag, len, v) rows that lie in no order; a group is one segment."""
    own = codec.with_segments(rows.withColumn("lp", F.col("tag")), new).drop("lp")
    if new.mode == "constant":
        packed = own.groupBy("measure", "seg").agg(F.sort_array(F.collect_list(F.struct(F.col("tag").alias("lp"), "v"))).alias("c"))
        return codec._pack(packed, new)
    return _encode_sorted(own.repartition("measure", "seg").sortWithinPartitions("measure", "tag"), new)


def _group_span(new: Cube) -> int:
    """Cells of a group of whole output segments."""
    return max(1, GROUP_CELLS // new.seg_cells) * new.seg_cells


def subrun_merge(seg: DataFrame, cube: Cube, order: tuple[int, ...], env: Env | None = None, tasks: int | None = None, fan_in: int | None = None, log: dict | None = None, scratch=None) -> tuple[DataFrame, Cube]:
    """Merge ready-sorted subruns without sorting items.

    The segments of a batch are cut into slices, one for each subrun and group of
    new segments; inside a slice tags ascend already. Slices are shuffled as
    arrays and merged pairwise by binary search. ``fan_in``: merge whole subruns,
    so many a round, each round written to ``scratch``; for studying the cost
    model only, since a run must fit a task.
    """
    new = target_cube(cube, order)
    how = runs.plan(cube.cards, order)
    span = _group_span(new)
    key_cards = tuple(cube.cards[i] for i in how.key)

    def slices(names: tuple[str, ...], grouped: bool):
        def run(batches):
            for b in batches:
                out = _Slices(names, cube.value_type)
                for m, lp, n, v in _ordered(b, cube.mode):
                    if cube.mode == "rle":
                        lp, n, v = codec.split(lp, n, v, request.unit(cube.cards, order))
                    tag = linear.tag_np(lp, cube.cards, order)
                    if cube.mode == "rle":  # a fragment can reach over the end of an output segment, or of a group of them
                        tag, n, at = codec.split(tag, n, np.arange(len(tag)), new.seg_cells)
                        lp, v = lp[at], v[at]
                    z = linear.codes_np(lp, cube.cards)
                    own = linear.lp_np(z[:, list(how.key)], key_cards) if how.key else np.zeros(len(lp), np.int64)
                    by = np.argsort(own, kind="stable")
                    own, tag, n, v = own[by], tag[by], n[by], v[by]
                    out.add(m, [tag // span, own] if grouped else [own], tag, n, v)
                yield from out.batches()
        return run

    cols = seg.select("measure", "runs", "vals")
    if fan_in:
        made = cols.mapInArrow(slices(("run_id",), False), _Slices(("run_id",), cube.value_type).schema)
        return _by_rounds(made, new, fan_in, scratch or Scratch(seg.sparkSession, "rounds"), log), new
    if log is not None:
        log |= {"runs": how.count}

    def merge(t: pa.Table) -> pa.Table:
        ends, tag, n, v = _lists(t)
        merged = merge_sorted([(tag[a:b], n[a:b], v[a:b]) for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())])
        return pa.Table.from_batches([codec.pack([(t["measure"][0].as_py(), *merged)], new)])

    names = ("part", "run")
    cut = cols.mapInArrow(slices(names, True), _Slices(names, cube.value_type).schema)
    return cut.groupBy("measure", "part").applyInArrow(merge, new.schema), new


def merge_sorted(parts: list, fan_in: int | None = None):
    """Merge (tag, len, v) with ascending tags, two by two; no comparison sort."""

    def two(a, b):
        at = np.searchsorted(a[0], b[0]) + np.arange(len(b[0]))
        here = np.ones(len(a[0]) + len(b[0]), bool)
        here[at] = False
        out = []
        for x, y in zip(a, b):
            masked = isinstance(x, np.ma.MaskedArray) or isinstance(y, np.ma.MaskedArray)
            z = (np.ma.empty if masked else np.empty)(len(here), np.result_type(x, y))
            z[here], z[at] = x, y
            out.append(z)
        return tuple(out)

    if fan_in is not None and fan_in < 2:
        raise ValueError("merging needs at least two buffers")
    parts = sorted(parts, key=lambda p: p[0][0])
    while len(parts) > 1:
        fan = fan_in or 2
        groups, parts = [parts[i:i + fan] for i in range(0, len(parts), fan)], []
        for g in groups:
            while len(g) > 1:
                g = [two(*g[i:i + 2]) if i + 1 < len(g) else g[i] for i in range(0, len(g), 2)]
            parts.append(g[0])
    return parts[0]


def bucket_append(seg: DataFrame, cube: Cube, order: tuple[int, ...], env: Env | None = None, scratch=None, log: dict | None = None) -> tuple[DataFrame, Cube]:
    """Swap neighbouring groups P,X,Y,T -> P,Y,X,T: route items to the bucket of their Y coordinate.

    What arrives in a bucket in source order is in final order, so slices of a
    source segment are appended by (bucket, source) and no item is compared. A
    group holds the slices of a stretch of whole new segments. With ``scratch``
    the slices rest in files, one folder for each such stretch, before they are
    appended. A chain of swaps makes any other order. ``log`` counts what the
    buckets hold: full blocks written, and flushes of a bucket's last, partial one.
    """
    swap = request.block_swap(cube.cards, order)
    if swap is None:
        steps = request.swaps(cube.cards, order)
        if steps is None:
            raise ValueError("this order takes more than two block swaps")
        if not steps:
            return seg, cube.permuted(order)
        for step in steps:
            seg, cube = bucket_append(seg, cube, step, env, scratch, log)
        return seg, cube
    new = target_cube(cube, order)
    p, x, y, t = swap
    span = _group_span(new)

    def route(batches):
        for b in batches:
            out = _Slices(("part", "bucket", "source"), cube.value_type)
            for m, lp, n, v in _ordered(b, cube.mode):
                if cube.mode == "rle":
                    lp, n, v = codec.split(lp, n, v, t)
                within, source = lp // t, lp // cube.seg_cells
                point, bucket = within // (x * y), within % y
                tag = ((point * y + bucket) * x + within // y % x) * t + lp % t
                full = point * y + bucket
                if cube.mode == "rle":
                    tag, n, at = codec.split(tag, n, np.arange(len(tag)), new.seg_cells)
                    full, source, v = full[at], source[at], v[at]
                by = np.argsort(full, kind="stable")  # buckets apart, arrival order kept
                full, source, tag, n, v = full[by], source[by], tag[by], n[by], v[by]
                out.add(m, [tag // span, full, source], tag, n, v)
            yield from out.batches()

    def append(table: pa.Table) -> pa.Table:
        by = np.lexsort((table["source"].to_numpy(), table["bucket"].to_numpy()))  # whole slices, not items
        ends, tag, n, v = _lists(table)
        size = np.diff(ends)[by]
        at = np.repeat(ends[by] - np.cumsum(size) + size, size) + np.arange(len(tag))
        return pa.Table.from_batches([codec.pack([(table["measure"][0].as_py(), tag[at], n[at], v[at])], new)])

    routed = seg.select("measure", "runs", "vals").mapInArrow(route, _Slices(("part", "bucket", "source"), cube.value_type).schema)
    if scratch is not None:
        routed = scratch.write(routed.withColumn("file", F.pmod(F.col("part"), F.lit(2000)).cast("int")), f"buckets{len(log or ())}", "file").drop("file")
    if log is not None:
        block = (env or Env()).block
        held = routed.groupBy("measure", "bucket").agg(F.sum(F.size("tag")).alias("n"))
        seen = held.agg(F.count("*"), F.sum("n"), F.sum(F.floor(F.col("n") / block)), F.sum((F.col("n") % block > 0).cast("int"))).first()
        log |= {"swaps": log.get("swaps", 0) + 1, "buckets": y, "points": p, "items": seen[1] or 0, "full_blocks": seen[2] or 0, "flushes": seen[3] or 0}
    return routed.groupBy("measure", "part").applyInArrow(append, new.schema), new


def transpose(seg: DataFrame, cube: Cube, order: tuple[int, ...], env: Env | None = None, method: str = "auto", items: int | None = None) -> tuple[DataFrame, Cube]:
    """By the named method, or by the chooser's; the number of items is counted from the segments' heads if not given."""
    env = env or Env(memory=1 << 22)
    if request.is_identity(cube.cards, order):
        return seg, cube.permuted(order)
    if method == "auto":
        n = items if items is not None else int(seg.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])
        method = chooser.choose(cube, order, env, n, rule="spark").method
    return {"sort": tag_sort, "slab": slab_scatter, "merge": subrun_merge, "bucket": bucket_append}[method](seg, cube, order, env)


def chain(seg: DataFrame, cube: Cube, *orders: tuple[int, ...], **how) -> tuple[DataFrame, Cube]:
    """Several transpositions as one: the orders are composed before anything moves."""
    whole = tuple(range(len(cube.axes)))
    for o in orders:
        whole = request.compose(whole, o)
    return transpose(seg, cube, whole, **how)
