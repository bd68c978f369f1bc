"""Frequent itemsets in one pass, with bounded error.

A set's life in the synopsis depends on its counts in each batch and on which
batches its prefix survives.  Batches are worked off in blocks of a fixed
number.  Within a block the baskets are dealt to parts of some batches in a row,
each counted in one task: first the sets that could enter in some batch are
looked for, then these and the stored ones are counted in every batch.  Each
set's counts are folded over the batches from what the stored synopsis says of
it, all sets of one length together, and a set is present only after batches
after which its prefix is.  After a block the synopsis is a table again; nothing
that came before the block is read any more.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.sets import one_less
from ..params import Params
from ..scratch import settled
from . import batch_sets

#: Batches that are worked off together: bounds the counts by batch of a set.
BLOCK = 8192

#: Baskets from which on a part is full.
PART = 1 << 16

#: Counts by set and batch that one task holds at a time.
CELLS = 1 << 22

#: Counts by set and batch, packed and without those of parts that lack the set, of the sets that are folded in one group; and the least groups.
GROUP_CELLS = 1 << 24
SPREAD = 8


def plan_batches(baskets: DataFrame, params: Params, beta: int | None = None, buffer_bytes: int | None = None) -> DataFrame:
    """``batch, first, last`` (baskets), ``before, here, started`` (complete buckets before and up to its end, buckets begun in it).

    Batches hold ``beta`` buckets, or the buckets that begin within the same
    ``buffer_bytes`` of the stream at four bytes an item (so at most one bucket more).
    """
    w = params.width
    if beta is None and buffer_bytes is None:
        raise ValueError("beta or buffer_bytes is needed")
    sized = baskets.groupBy((F.floor((F.col("tid") - 1) / w) + 1).cast("long").alias("bucket")).agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("items")), F.lit(0)).alias("ids"))
    if beta is not None:
        per = sized.withColumn("batch", (F.floor((F.col("bucket") - 1) / beta) + 1).cast("long"))
    else:
        # running bytes without a global sort: sums of slices of buckets, and running sums inside each
        cut = sized.withColumn("slice", F.floor(F.col("bucket") / 4096))
        whole = cut.groupBy("slice").agg(F.sum("ids").alias("s"))
        ahead = whole.alias("a").join(F.broadcast(whole.alias("b")), F.expr("b.slice < a.slice"), "left").groupBy("a.slice").agg(F.coalesce(F.sum("b.s"), F.lit(0)).alias("ahead"))
        inside = W.partitionBy("slice").orderBy("bucket").rowsBetween(W.unboundedPreceding, W.currentRow)
        at = cut.join(F.broadcast(ahead), "slice").withColumn("begin", 4 * (F.col("ahead") + F.sum("ids").over(inside) - F.col("ids")))
        per = at.withColumn("batch", (F.floor(F.col("begin") / buffer_bytes) + 1).cast("long"))
    grouped = per.groupBy("batch").agg(F.min("bucket").alias("b0"), F.max("bucket").alias("b1"), F.sum("n").alias("n"))
    return grouped.select("batch", ((F.col("b0") - 1) * w + 1).alias("first"), ((F.col("b0") - 1) * w + F.col("n")).alias("last"), (F.col("b0") - 1).alias("before"), F.expr(f"((b0 - 1) * {w} + n) div {w}").alias("here"), (F.col("b1") - F.col("b0") + 1).alias("started"))


@dataclass
class Clock:
    """Per batch, in order: least count to enter, undercount at entry, the f + delta that no survivor may fall to, first and last basket."""

    enter: list[int]
    born: list[int]
    drop: list[int]
    starts: list[int]
    ends: list[int]

    @property
    def batches(self) -> int:
        return len(self.enter)

    def part(self, first: int, stop: int) -> Clock:
        return Clock(*(x[first:stop] for x in (self.enter, self.born, self.drop, self.starts, self.ends)))


def lossy_clock(plan: DataFrame, params: Params, admit: str, final_prune: bool) -> Clock:
    rows = plan.orderBy("batch").collect()  # one row a batch
    more = 0 if admit == "ge" else 1
    drop = [r["here"] for r in rows]
    enter = [r["started"] + more for r in rows]
    if final_prune and rows:
        drop[-1] = params.support.numerator * rows[-1]["last"] // params.support.denominator
        enter[-1] = max(enter[-1], drop[-1] - rows[-1]["before"] + 1)
    return Clock(enter, [r["before"] for r in rows], drop, [r["first"] for r in rows], [r["last"] for r in rows])


def later(clock: Clock, baskets: int, buckets: int) -> Clock:
    """The clock of a load that begins after so many baskets and complete buckets."""
    return Clock(clock.enter, [x + buckets for x in clock.born], [x + buckets for x in clock.drop], [x + baskets for x in clock.starts], [x + baskets for x in clock.ends])


@dataclass
class Parts:
    """Batches in a row that one task counts, and for each part of the stream its first batch and their number."""

    first: list[int]
    batches: list[int]

    @classmethod
    def of(cls, clock: Clock) -> Parts:
        first, batches, held = [], [], PART
        for k in range(clock.batches):
            if held >= PART:
                first, batches, held = [*first, k], [*batches, 0], 0
            batches[-1] += 1
            held += clock.ends[k] - clock.starts[k] + 1
        return cls(first, batches)


def _with_part(baskets: DataFrame, clock: Clock, parts: Parts) -> DataFrame:
    """``part, batch, items, w``: the baskets of the clock's batches, equal ones of a batch once with their number."""
    starts, begins = np.array(clock.starts), np.array(parts.first)
    kind = baskets.schema["items"].dataType.simpleString()
    held = baskets.select("tid", "items").filter(F.col("tid").between(clock.starts[0], clock.ends[-1]))

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = np.searchsorted(starts, b.column(0).to_numpy(), "right") - 1
            yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(begins, at, "right") - 1, pa.int32()), pa.array(at, pa.int32()), b.column(1)], ["part", "batch", "items"])

    if len(set(np.diff(starts))) < 2 and len(set(np.diff(begins))) < 2:
        # batches begin at equal distances, and so do parts
        wide, many = (int(x[1] - x[0]) if len(x) > 1 else 1 << 62 for x in (starts, begins))
        at = held.withColumn("batch", F.expr(f"cast((tid - {starts[0]}) div {wide} as int)"))
        placed = at.select(F.expr(f"cast(batch div {many} as int)").alias("part"), "batch", "items")
    else:
        placed = held.mapInArrow(number, f"part int, batch int, items {kind}")
    return placed.groupBy("part", "batch", "items").agg(F.count("*").alias("w"))


def _mined(placed: DataFrame, clock: Clock, parts: Parts, local: bool, max_len: int | None) -> DataFrame:
    """A row for each part: its baskets as bytes (``part, values, size, code, batch, weight``), its items' counts (``counts``:
    ``item``, ``x``: packed by batch, ``n``: their sum) and, where ``local``, its sets that could enter (``sets``)."""
    item = placed.schema["items"].dataType.elementType.simpleString()
    enter = np.array(clock.enter)

    def run(key: tuple, table: pa.Table) -> pa.Table:
        p = key[0].as_py()
        part = batch_sets.Part.of(table, parts.first[p], parts.batches[p])
        kind = table.schema.field("items").type
        counts = batch_sets.item_counts(part)
        struct = pa.StructArray.from_arrays([part.values, _packed(counts), pa.array(counts.sum(axis=1), pa.int64())], ["item", "x", "n"])
        sets = _local(part, enter, None, max_len, kind) if local else pa.array([], kind)
        row = {"part": pa.array([p], pa.int32()), "values": _row(part.values)}
        row |= {name: pa.array([x.tobytes()], pa.binary()) for name, x in part.packed().items()}
        return pa.table({**row, "counts": _row(struct), "sets": _row(sets)})

    schema = f"part int, values array<{item}>, size binary, code binary, batch binary, weight binary, counts array<struct<item: {item}, x: binary, n: long>>, sets array<array<{item}>>"
    return placed.repartition(_seats(parts), "part").groupBy("part").applyInArrow(run, schema)


def _seats(parts: Parts) -> int:
    """Tasks that parts are dealt to by hash: parts differ in work, and of a few parts hardly two should meet."""
    return max(len(parts.first), min(256, 16 * len(parts.first)))


def _row(values: pa.Array) -> pa.Array:
    """All values as one list."""
    return pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), values)


def _part_of(row: pa.RecordBatch | pa.Table, parts: Parts) -> batch_sets.Part:
    """The part that one row of ``_mined`` holds."""
    p = row.column("part")[0].as_py()
    packed = {name: np.frombuffer(row.column(name)[0].as_buffer(), kind) for name, kind in batch_sets.PACKED.items()}
    return batch_sets.Part.unpacked(row.column("values")[0].values, packed, parts.first[p], parts.batches[p])


def _local(part: batch_sets.Part, enter: np.ndarray, alive: np.ndarray | None, max_len: int | None, kind: pa.DataType) -> pa.Array:
    """A part's sets that could enter, each once, as lists."""
    by_size: dict[int, list[np.ndarray]] = {}
    for sets in batch_sets.local_sets(part, enter[part.first : part.first + part.batches], alive, max_len):
        by_size.setdefault(sets.shape[1], []).append(sets)
    out = [_lists(part.values, np.unique(np.concatenate(x), axis=0) if len(x) > 1 else x[0]).cast(kind) for x in by_size.values()]
    return pa.concat_arrays([pa.array([], kind), *out])


def _packed(counts: np.ndarray) -> pa.Array:
    """Each row of counts as bytes, in the least of three widths that holds all of them."""
    most = counts.max(initial=0)
    kept = np.ascontiguousarray(counts.astype(np.uint8 if most < 1 << 8 else np.uint16 if most < 1 << 16 else np.int64))
    ends = np.arange(len(kept) + 1, dtype=np.int64) * kept.shape[1] * kept.itemsize
    return pa.Array.from_buffers(pa.large_binary(), len(kept), [None, pa.py_buffer(ends), pa.py_buffer(kept)]).cast(pa.binary())


def _lists(values: pa.Array, codes: np.ndarray) -> pa.Array:
    """Rows of codes as lists of the values they stand for."""
    ends = np.arange(len(codes) + 1, dtype=np.int32) * codes.shape[1]
    return pa.ListArray.from_arrays(pa.array(ends), values.take(pa.array(codes.ravel())))


def codes_of(sets: pa.Array, values: pa.Array, size: int) -> np.ndarray:
    """Lists of one size as rows of codes, -1 for an item without one."""
    return pc.fill_null(pc.index_in(sets.flatten(), value_set=values), -1).to_numpy(zero_copy_only=False).astype(np.int64).reshape(-1, size)


def _one(column: pa.ChunkedArray) -> pa.Array:
    out = column.combine_chunks()
    return out if isinstance(out, pa.Array) else pa.concat_arrays(out.chunks) if out.num_chunks else pa.array([], column.type)


def _bits_of(part_bits: pa.Array, bits: int) -> np.ndarray:
    """Packed bits of rows as booleans; a row without bytes has none set."""
    out = np.zeros((len(part_bits), bits), bool)
    for i, x in enumerate(part_bits.to_pylist()):
        if x:
            out[i] = np.unpackbits(np.frombuffer(x, np.uint8), count=bits)
    return out


def _alive_by_part(level: DataFrame, parts: Parts, batches: int) -> DataFrame:
    """``part, item, alive``: items that are alive after some batch of a part, and after which of its batches."""
    item = level.schema["itemset"].dataType.elementType.simpleString()

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in rows:
            alive = _bits_of(b.column("alive"), batches)
            for p, (lo, m) in enumerate(zip(parts.first, parts.batches, strict=True)):
                here = alive[:, lo : lo + m]
                some = np.flatnonzero(here.any(axis=1))
                if len(some):
                    bits = pa.array([x.tobytes() for x in np.packbits(here[some], axis=1)], pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), p), pa.int32()), pc.list_flatten(b.column("itemset").take(pa.array(some))), bits], ["part", "item", "alive"])

    return level.select("itemset", "alive").mapInArrow(run, f"part int, item {item}, alive binary")


def _local_sets(mined: DataFrame, clock: Clock, parts: Parts, starts: DataFrame, max_len: int | None) -> DataFrame:
    """``itemset`` of sets of two items or more that reach the count to enter in some batch, begun by an item that ``starts``
    (``part, item, alive``) tells to be alive there."""
    item = mined.schema["values"].dataType.elementType.simpleString()
    enter = np.array(clock.enter)

    def found(row: pa.Table, open_: pa.Table) -> pa.Table:
        kind = pa.list_(row.schema.field("values").type.value_type)
        if not row.num_rows:
            return pa.table({"itemset": pa.array([], kind)})
        part = _part_of(row, parts)
        alive = np.zeros((len(part.values), part.batches), bool)
        code = codes_of(pa.ListArray.from_arrays(pa.array(np.arange(open_.num_rows + 1), pa.int32()), _one(open_.column("item"))), part.values, 1)[:, 0]
        alive[code[code >= 0]] = _bits_of(_one(open_.column("alive")), part.batches)[code >= 0]
        return pa.table({"itemset": _local(part, enter, alive, max_len, kind)})

    n = _seats(parts)
    held = mined.drop("counts", "sets").repartition(n, "part")
    return held.groupBy("part").cogroup(starts.repartition(n, "part").groupBy("part")).applyInArrow(found, f"itemset array<{item}>")


def _set_counts(mined: DataFrame, wanted: DataFrame, parts: Parts, shards: int) -> DataFrame:
    """``id, part, x``: packed counts by batch of wanted sets (``id, itemset``, with all their prefixes of two items or more).

    Each part meets the wanted sets of a shard, which agree in their first two items.
    """
    n = len(parts.first)
    dealt = wanted.groupBy(F.pmod(F.xxhash64(F.slice("itemset", 1, 2)), F.lit(shards)).cast("int").alias("shard")).agg(F.collect_list(F.struct("id", "itemset")).alias("sets"))
    dealt = dealt.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).repartition(n * shards, "part", "shard")
    read = mined.drop("counts", "sets").withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1)))).repartition(n * shards, "part", "shard")

    def run(row: pa.Table, asked: pa.Table) -> pa.Table:
        ids, at, xs = [pa.array([], pa.int64())], [pa.array([], pa.int32())], [pa.array([], pa.binary())]
        if row.num_rows and asked.num_rows:
            part = _part_of(row, parts)
            sets = asked.column("sets")[0].values
            lists, names = sets.field("itemset"), sets.field("id").to_numpy()
            sizes = pc.list_value_length(lists).to_numpy()
            by_size = []
            for size in range(2, sizes.max() + 1):
                chosen = np.flatnonzero(sizes == size)
                codes = codes_of(lists.take(pa.array(chosen)), part.values, size)
                known = (codes >= 0).all(axis=1)
                by_size.append((names[chosen][known], codes[known]))
            for some, counts in batch_sets.set_counts(part, by_size):
                ids.append(pa.array(some, pa.int64()))
                at.append(pa.array(np.full(len(some), row.column("part")[0].as_py()), pa.int32()))
                xs.append(_packed(counts))
        return pa.table({"id": pa.chunked_array(ids), "part": pa.chunked_array(at), "x": pa.chunked_array(xs)})

    return read.groupBy("part", "shard").cogroup(dealt.groupBy("part", "shard")).applyInArrow(run, "id long, part int, x binary")


def _folded(clock: Clock, parts: Parts, xs: pa.Array, f: np.ndarray, d: np.ndarray, allowed: Callable[[np.ndarray], np.ndarray | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of sets with ``f, d`` before and ``xs`` (part, x: packed counts by batch): the places of those that live after some
    batch, and their f, delta and bits (rows of bytes). ``allowed`` tells from the counts after which batches each may be present."""
    enter, born, drop = (np.array(x, np.int64) for x in (clock.enter, clock.born, clock.drop))
    counts = np.zeros((clock.batches, len(xs)), np.int64)
    flat = xs.flatten()
    owner = np.repeat(np.arange(len(xs)), pc.fill_null(pc.list_value_length(xs), 0).to_numpy(zero_copy_only=False))
    part, data = flat.field("part").to_numpy(zero_copy_only=False), flat.field("x").to_pylist()
    for p in np.unique(part):
        lo, m = parts.first[p], parts.batches[p]
        by_width: dict[int, list[int]] = {}
        for i in np.flatnonzero(part == p):
            by_width.setdefault(len(data[i]) // m, []).append(i)
        for width, places in by_width.items():
            table = np.frombuffer(b"".join(data[i] for i in places), {1: np.uint8, 2: np.uint16, 8: np.int64}[width]).reshape(-1, m)
            counts[lo : lo + m, owner[places]] = table.T
    may = allowed(counts)
    alive = np.zeros((clock.batches, len(xs)), bool)
    for k in range(clock.batches):
        c = counts[k]
        was = f > 0
        f = f + c
        d = np.where(was, d, born[k])
        keep = np.where(was, f + d > drop[k], c >= max(1, enter[k]))
        if may is not None:
            keep &= may[k]
        f, d = f * keep, d * keep
        alive[k] = keep
    some = np.flatnonzero(alive.any(axis=0))
    return some, f[some], d[some], np.packbits(alive[:, some].T, axis=1)


def _bytes(bits: np.ndarray) -> pa.Array:
    return pa.array([x.tobytes() for x in bits], pa.binary())


def fold_batches(rows: DataFrame, clock: Clock, parts: Parts, params: Params) -> DataFrame:
    """``itemset, f, delta, alive`` (bits: batches after which the set is present) from ``itemset``, ``f0, d0`` (what the
    synopsis held before), ``xs`` (part, x: packed counts by batch), ``open`` (bits of the subsets that must be present; none:
    always) and ``n0`` (count before, where an item is shut out while its whole count is below eps N; null otherwise).

    Sets go batch after batch side by side, as many as a few million counts make up.
    """
    ends = np.array(clock.ends, np.int64)
    kind = rows.schema["itemset"].dataType.simpleString()
    at_once = max(1, CELLS // clock.batches)
    num, den = params.error.numerator, params.error.denominator

    def allowed(b: pa.RecordBatch, counts: np.ndarray) -> np.ndarray | None:
        lists, before = b.column("open"), b.column("n0")
        if before.null_count < len(before):
            so_far = np.cumsum(counts, axis=0) + before.to_numpy(zero_copy_only=False).astype(np.int64)
            return so_far * den >= (ends * num)[:, None]
        if not len(lists.flatten()):
            return None
        out = np.ones((clock.batches, len(b)), bool)
        owner = np.repeat(np.arange(len(b)), pc.list_value_length(lists).to_numpy(zero_copy_only=False))
        for i, x in zip(owner, lists.flatten().to_pylist(), strict=True):
            out[:, i] &= np.unpackbits(np.frombuffer(x, np.uint8), count=clock.batches).astype(bool) if x else False
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for lo in range(0, len(whole), at_once):
                b = whole.slice(lo, at_once)
                f0, d0 = (b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("f0", "d0"))
                some, f, d, bits = _folded(clock, parts, b.column("xs"), f0, d0, lambda counts, b=b: allowed(b, counts))
                yield pa.RecordBatch.from_arrays([b.column("itemset").take(pa.array(some)), pa.array(f, pa.int64()), pa.array(d, pa.int64()), _bytes(bits)], ["itemset", "f", "delta", "alive"])

    wanted = rows.select("itemset", "f0", "d0", "xs", "open", "n0")
    return wanted.mapInArrow(run, f"itemset {kind}, f long, delta long, alive binary")


def fold_trees(rows: DataFrame, clock: Clock, parts: Parts, groups: int) -> DataFrame:
    """``itemset, f, delta, alive`` of sets of two items or more that are present only after batches after which their prefix is.

    ``rows`` (``itemset, f0, d0, xs``, ``root``: the bits of the first item) go by their first two items to so many groups;
    in a group all sets of one size are folded together, then those of the next, whose prefixes lie in the same group.
    """
    kind = rows.schema["itemset"].dataType.simpleString()
    at_once = max(1, CELLS // clock.batches)

    def run(key: tuple, table: pa.Table) -> pa.Table:
        sets, xs, root = (_one(table.column(c)) for c in ("itemset", "xs", "root"))
        f0, d0 = (table.column(c).to_numpy().astype(np.int64) for c in ("f0", "d0"))
        sizes = pc.list_value_length(sets).to_numpy()
        coded = sets.flatten().dictionary_encode()
        code, k, begins = coded.indices.to_numpy().astype(np.int64), len(coded.dictionary), np.cumsum(sizes) - sizes
        out, levels, above = [], [], None
        for size in range(2, sizes.max() + 1):
            at = np.flatnonzero(sizes == size)
            items = code[begins[at][:, None] + np.arange(size)]
            # living sets of one size less are numbered; those of another prefix never live
            parent, there = items[:, 0], np.ones(len(at), bool)
            for j, keys in enumerate(levels):
                own = parent * k + items[:, j + 1]
                parent = np.minimum(np.searchsorted(keys, own), max(0, len(keys) - 1))
                there &= (keys[parent] == own) if len(keys) else False
            at, parent, last = at[there], parent[there], items[there, -1]
            found, names = [], []
            for lo in range(0, len(at), at_once):
                here = at[lo : lo + at_once]
                opened = np.frombuffer(b"".join(root.take(pa.array(here)).to_pylist()), np.uint8).reshape(len(here), -1) if above is None else above[parent[lo : lo + at_once]]
                may = lambda _, opened=opened: np.unpackbits(opened, axis=1, count=clock.batches).T.astype(bool)
                some, f, d, bits = _folded(clock, parts, xs.take(pa.array(here)), f0[here], d0[here], may)
                out.append(pa.table({"itemset": sets.take(pa.array(here[some])), "f": f, "delta": d, "alive": _bytes(bits)}))
                found.append(bits)
                names.append((parent * k + last)[lo : lo + at_once][some])
            if not sum(map(len, names)):
                break
            order = np.argsort(np.concatenate(names))
            levels.append(np.concatenate(names)[order])
            above = np.concatenate(found)[order]
        nothing = pa.table({"itemset": sets.slice(0, 0), "f": pa.array([], pa.int64()), "delta": pa.array([], pa.int64()), "alive": pa.array([], pa.binary())})
        return pa.concat_tables([nothing, *out])

    group = F.pmod(F.xxhash64(F.slice("itemset", 1, 2)), F.lit(groups)).cast("int").alias("group")
    dealt = rows.select("itemset", "f0", "d0", "xs", "root", group).repartition(groups, "group")
    return dealt.groupBy("group").applyInArrow(run, f"itemset {kind}, f long, delta long, alive binary")


def _by_part() -> Column:
    return F.collect_list(F.struct("part", "x")).alias("xs")


def _before(name: str) -> Column:
    return F.coalesce(name, F.lit(0)).cast("long").alias(name)


def grow(baskets: DataFrame, params: Params, clock: Clock, old: DataFrame, max_len: int | None, prune: str, seen: DataFrame | None) -> tuple[DataFrame, DataFrame | None]:
    """One block: ``itemset, f, delta, alive`` (bits by batch) of all sets that live at some time in it, and the item counts so far.

    ``old`` (``itemset, f, delta``) is the synopsis before the block; ``seen`` (``item, n``), where given, the exact counts of
    items before it: an item is then shut out after batches where its whole count so far is below eps N. A set that lives has
    reached the count to enter in one batch with all its prefixes, or was there before: such sets are looked for in each
    batch, and counted in all of them. Their counts are folded a size of sets at a time, up to ``max_len`` where given.
    """
    if prune not in ("prefix", "all_subsets"):
        raise ValueError("prune is 'prefix' or 'all_subsets'")
    parts = Parts.of(clock)
    many = max_len is None or max_len > 1
    mined = settled(_mined(_with_part(baskets, clock, parts), clock, parts, many and seen is None, max_len), narrow=True)
    counted = mined.select("part", F.explode("counts").alias("c")).select("c.item", "part", "c.x", "c.n")
    held = old.select("itemset", F.col("f").alias("f0"), F.col("delta").alias("d0"))
    singles = held.filter(F.size("itemset") == 1).select(F.get("itemset", 0).alias("item"), "f0", "d0")
    rows = counted.groupBy("item").agg(_by_part()).join(singles, "item", "full_outer")
    if seen is not None:
        rows = rows.join(seen.withColumnRenamed("n", "n0"), "item", "left").withColumn("n0", _before("n0"))
        seen = settled(seen.unionByName(counted.select("item", "n")).groupBy("item").agg(F.sum("n").alias("n")))
    else:
        rows = rows.withColumn("n0", F.lit(None).cast("long"))
    none = F.array().cast("array<binary>").alias("open")
    nothing = F.array().cast(dict(counted.groupBy("item").agg(_by_part()).dtypes)["xs"])
    level = settled(fold_batches(rows.select(F.array("item").alias("itemset"), _before("f0"), _before("d0"), F.coalesce("xs", nothing).alias("xs"), none, "n0"), clock, parts, params))
    levels = [level]
    if not many:
        return level, seen
    # no other set is ever admitted
    local = mined.select(F.explode("sets").alias("itemset")) if seen is None else _local_sets(mined, clock, parts, _alive_by_part(level, parts, clock.batches), max_len)
    wanted = local.distinct().join(held.filter(F.size("itemset") > 1), "itemset", "full_outer").select("itemset", _before("f0"), _before("d0"))
    wanted = settled(wanted.withColumn("id", F.monotonically_increasing_id()))
    number, longest = wanted.agg(F.count("*"), F.coalesce(F.max(F.size("itemset")), F.lit(1))).first()
    if not number:
        return level, seen
    shards = 1 + number * max(parts.batches) // CELLS
    found = _set_counts(mined, wanted.select("id", "itemset"), parts, shards).groupBy("id").agg(_by_part())
    rows = wanted.join(found, "id", "left").select("itemset", "f0", "d0", F.coalesce("xs", nothing).alias("xs"))
    if prune == "prefix":
        roots = level.select(F.get("itemset", 0).alias("first"), F.col("alive").alias("root"))
        rooted = rows.withColumn("first", F.get("itemset", 0)).join(roots, "first").drop("first")
        groups = max(SPREAD, 1 + number * clock.batches // GROUP_CELLS)
        return level.unionByName(settled(fold_trees(rooted, clock, parts, groups))), seen
    rows = settled(rows)
    for size in range(2, longest + 1):
        here = rows.filter(F.size("itemset") == size)
        subsets = here.select("itemset", F.explode(one_less(F.col("itemset"))).alias("part")).join(level.select(F.col("itemset").alias("part"), "alive"), "part", "left")
        # a subset that never lives has no bits
        both = subsets.groupBy("itemset").agg(F.collect_list(F.coalesce("alive", F.lit(b""))).alias("open"))
        opened = here.join(both, "itemset")
        level = settled(fold_batches(opened.withColumn("n0", F.lit(None).cast("long")), clock, parts, params))
        if level.isEmpty():
            break
        levels.append(level)
    out = levels[0]
    for x in levels[1:]:
        out = out.unionByName(x)
    return out, seen


def _entries_by_batch(living: DataFrame, batches: int, first: int) -> DataFrame:
    """``batch, entries`` from the bits of sets; ``first`` batches came before."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in rows:
            entries = np.zeros(batches, np.int64)
            for x in b.column(0).to_pylist():
                entries += np.unpackbits(np.frombuffer(x, np.uint8), count=batches)
            some = np.flatnonzero(entries)
            yield pa.RecordBatch.from_arrays([pa.array(some + 1 + first, pa.int32()), pa.array(entries[some], pa.int64())], ["batch", "entries"])

    return living.select("alive").mapInArrow(run, "batch int, entries long").groupBy("batch").agg(F.sum("entries").alias("entries"))


def no_sets(baskets: DataFrame) -> DataFrame:
    return baskets.sparkSession.createDataFrame([], f"itemset {baskets.schema['items'].dataType.simpleString()}, f long, delta long")


def in_blocks(baskets: DataFrame, params: Params, clock: Clock, old: DataFrame, max_len: int | None, prune: str, seen: DataFrame | None, trace: bool = False, block: int = BLOCK) -> tuple[DataFrame, DataFrame | None, DataFrame | None]:
    """The synopsis ``itemset, f, delta`` after all batches of the clock, item counts so far, and with ``trace`` also
    ``batch, entries``, which is added up from what the same pass has written once it is asked for."""
    traced = None
    for first in range(0, clock.batches, block):
        part = clock.part(first, first + block)
        living, seen = grow(baskets, params, part, old, max_len, prune, seen)
        old = settled(living.filter("f > 0").select("itemset", "f", "delta"))
        if trace:
            here = _entries_by_batch(living, part.batches, first)
            traced = here if traced is None else traced.unionByName(here)
    if trace and traced is None:
        traced = old.select(F.lit(0).alias("batch"), F.lit(0).cast("long").alias("entries")).limit(0)
    return old, seen, traced


def lossy_itemsets(
    baskets: DataFrame, params: Params, beta: int | None = None, buffer_bytes: int | None = None, max_len: int | None = None, admit: str = "ge",
    prune: str = "prefix", singleton_prune: bool = False, final_prune: bool = False, trace: bool = False, block: int = BLOCK,
) -> DataFrame:
    """``itemset, f, delta, level`` of all sets in the synopsis after all baskets (``tid`` from 1 on, sorted distinct ``items``).

    ``prune`` "prefix" extends only sets whose prefix survived the batch,
    "all_subsets" only those all of whose subsets did. ``singleton_prune``
    leaves out items whose exact count so far is below eps N. ``final_prune``
    uses the support in the last batch: fewer sets, the same answers from the
    support on, and no state to go on from. With ``trace`` the result is
    ``batch, entries`` instead. Sets have any length unless ``max_len`` is given.
    """
    found, traced = traced_itemsets(baskets, params, beta, buffer_bytes, max_len, admit, prune, singleton_prune, final_prune, trace, block)
    return traced if trace else found


def traced_itemsets(
    baskets: DataFrame, params: Params, beta: int | None = None, buffer_bytes: int | None = None, max_len: int | None = None, admit: str = "ge",
    prune: str = "prefix", singleton_prune: bool = False, final_prune: bool = False, trace: bool = True, block: int = BLOCK,
) -> tuple[DataFrame, DataFrame | None]:
    """Both results of ``lossy_itemsets``, without and with ``trace``, from one pass."""
    clock = lossy_clock(plan_batches(baskets, params, beta, buffer_bytes), params, admit, final_prune)
    none = no_sets(baskets)
    item = baskets.schema["items"].dataType.elementType.simpleString()
    seen = baskets.sparkSession.createDataFrame([], f"item {item}, n long") if singleton_prune else None
    found, _, traced = in_blocks(baskets, params, clock, none, max_len, prune, seen, trace, block)
    return found.select("itemset", "f", "delta", (F.size("itemset") - 1).alias("level")), traced


def to_preorder(sets: DataFrame) -> DataFrame:
    """The synopsis as a pre-order table ``itemset, tree, item, f, delta, level``: sorted by set, each row its last item,
    ``tree`` the item at its root.

    Sorting by set is a range partitioning, so the table is as large as storage, not as one memory.
    """
    return sets.select("itemset", F.get("itemset", 0).alias("tree"), F.element_at("itemset", -1).alias("item"), "f", "delta", "level").orderBy("itemset")


def from_preorder(rows: DataFrame, place: str = "place") -> DataFrame:
    """Sets from rows ``place, tree, item, f, delta, level`` in pre-order: a row's ancestors are the last rows of each lower level.

    Trees are independent groups; levels are as many as the table has.
    """
    depth = rows.agg(F.coalesce(F.max("level"), F.lit(-1))).first()[0] + 1
    if not depth:
        return rows.select(F.array("item").alias("itemset"), "f", "delta", "level")
    w = W.partitionBy("tree").orderBy(place).rowsBetween(W.unboundedPreceding, W.currentRow)
    wide = rows.select("*", *[F.last(F.when(F.col("level") == k, F.col("item")), ignorenulls=True).over(w).alias(f"l{k}") for k in range(depth)])
    return wide.select(F.slice(F.array(*[f"l{k}" for k in range(depth)]), 1, F.col("level") + 1).alias("itemset"), "f", "delta", "level")


def mine_shard(baskets: list[list], width: int, beta: int, max_len: int | None, admit: str) -> tuple[dict, int]:
    """One shard's synopsis by depth-first extension of prefixes, batch after batch: sets to (f, delta), and its buckets."""
    state: dict[tuple, tuple[int, int]] = {}
    n = len(baskets)
    size = width * beta
    for first in range(0, n, size):
        part = baskets[first : first + size]
        before, here = first // width, min(first + size, n) // width
        started = -(-len(part) // width)
        need = started if admit == "ge" else started + 1
        fresh: dict[tuple, tuple[int, int]] = {}
        under: dict[tuple, set] = {}
        for s in state:
            under.setdefault(s[:-1], set()).add(s[-1])
        todo: list[tuple[tuple, list[tuple[int, int]]]] = [((), [(t, 0) for t in range(len(part))])]
        while todo:
            prefix, places = todo.pop()
            found: dict = {}
            for t, p in places:
                basket = part[t]
                for q in range(p, len(basket)):
                    found.setdefault(basket[q], []).append((t, q + 1))
            for item in set(found) | under.get(prefix, set()):
                s = (*prefix, item)
                hits = found.get(item, ())
                old = state.get(s)
                if old:
                    now = (old[0] + len(hits), old[1])
                    if sum(now) <= here:
                        continue
                elif len(hits) >= max(1, need):
                    now = (len(hits), before)
                else:
                    continue
                fresh[s] = now
                if max_len is None or len(s) < max_len:
                    todo.append((s, list(hits)))
        state = fresh
    return state, n // width


def lossy_itemsets_sharded(baskets: DataFrame, params: Params, shard: Column, beta: int = 5, max_len: int | None = None, admit: str = "ge") -> DataFrame:
    """``itemset, f, delta, level`` merged from one synopsis a shard: a single shuffle, no loop on the driver.

    A shard is mined in one task and held there: choose shards of some megabytes of baskets (``shard`` an expression of
    the basket; ``shards_of`` gives one by bytes).
    """
    item = baskets.schema["items"].dataType.elementType.simpleString()

    def run(key: tuple, table: pa.Table) -> pa.Table:
        order = table.sort_by("tid")
        state, buckets = mine_shard(order.column("items").to_pylist(), params.width, beta, max_len, admit)
        sets = sorted(state)
        return pa.table(
            {
                "itemset": pa.array([list(s) for s in sets] + [None], pa.list_(table.schema.field("items").type.value_type)),
                "f": pa.array([state[s][0] for s in sets] + [table.num_rows], pa.int64()), "d": pa.array([state[s][1] - buckets for s in sets] + [buckets], pa.int64()),
            }
        )

    parts = baskets.select("tid", "items", shard.alias("shard")).groupBy("shard").applyInArrow(run, f"itemset array<{item}>, f long, d long")
    every = parts.filter("itemset is null").agg(F.coalesce(F.sum("d"), F.lit(0)).alias("all_buckets"))
    summed = parts.filter("itemset is not null").groupBy("itemset").agg(F.sum("f").alias("f"), F.sum("d").alias("d"))
    return summed.crossJoin(F.broadcast(every)).select("itemset", "f", (F.col("d") + F.col("all_buckets")).alias("delta"), (F.size("itemset") - 1).alias("level"))


def shards_of(baskets: DataFrame, shard_bytes: int = 16 << 20) -> Column:
    """A shard number for each basket, so that shards hold about ``shard_bytes`` at four bytes an item."""
    size = baskets.agg(F.coalesce(F.sum(F.size("items") + 2), F.lit(0))).first()[0]
    return F.pmod("tid", F.lit(max(1, -(-4 * int(size) // shard_bytes))))
