"""Order-dependent sketches: routing, and an Arrow kernel that folds each shard in stream order.

Items become fingerprints before the shuffle; a shard's rows reach one task, sorted by their sequence. Layouts:
``global`` folds the stream in one shard, ``combine`` folds each part of the corpus on its own and adds the grids,
``sharded`` sends each item to one of ``parts`` smaller grids, so no grid is merged and each item still sees all its
updates in order. ``planner.choose_layout`` picks one by sizes.

The kernel takes many shards in lockstep: the n-th updates of all shards at hand touch different grids, so they are one
array operation. When few shards are left with updates, those go on one by one. Equal neighbours are folded as one
update first, which changes nothing for methods without windows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import FINGERPRINT, addressed, cell_numbers, shard_of, with_fingerprint
from ..spec import SketchSpec
from .additive import located
from .sketch import Sketch

#: Rows held by the kernel at once, bytes of the grids that go in lockstep, and the fewest shards worth an array operation.
ROWS, LOCKSTEP_BYTES, FEW = 1 << 18, 64 << 20, 12
CELL, CLOCK, UPDATE = 0, 1, 2  # kinds of kernel rows: a cell to start from, a shard's clock, an update


def counters(spec: SketchSpec) -> int:
    return spec.width * (1 if spec.family == "flat" else spec.d)


class Grid:
    """Counters of one shard, its clock, and the update rules one update at a time."""

    def __init__(self, spec: SketchSpec, values: list[int] | None = None, tokens: int = 0, windows: int = 0) -> None:
        self.spec, self.values = spec, values or [0] * counters(spec)
        self.tokens, self.windows = tokens, windows
        self.window = spec.window if spec.update.startswith("decay") else math.inf
        self.rule = self.lift_signed if spec.update == "raise_signed" else self.lift

    def lift(self, at: list[int], c: int) -> None:
        v = self.values
        level = min([v[i - 1] for i in at]) + c
        for i in at:
            if v[i - 1] < level:
                v[i - 1] = level

    def lift_signed(self, at: list[int], c: int) -> None:
        v = self.values
        seen = [v[i - 1] if i > 0 else -v[-i - 1] for i in at]
        level = sorted(seen)[len(seen) // 2] + c
        bounded = self.spec.signed_rule == "bounded"
        for i, x in zip(at, seen):
            if x < level:
                to = min(level, x + c) if bounded else level
                v[abs(i) - 1] = to if i > 0 else -to

    def update(self, at: list[int], c: int) -> None:
        """Take ``c`` more of the item with signed cell numbers ``at``."""
        if c < 0:
            raise ValueError("a conservative update cannot take counts back")
        self.rule(at, c)
        self.tokens += c
        while self.tokens >= self.window * (self.windows + 1):
            self.sweep()

    def sweep(self) -> None:
        """Close a window: small positive counters lose one."""
        self.windows += 1
        v = np.array(self.values, np.int64)
        v[(v > 0) & (v <= threshold(self.spec, np.array(self.windows)))] -= 1
        self.values = v.tolist()


def threshold(spec: SketchSpec, t: np.ndarray) -> np.ndarray:
    """The largest counter that loses one when window ``t`` closes."""
    if spec.update == "decay_linear":
        return t
    root = np.sqrt(t.astype(np.float64)).astype(np.int64)
    root = root - (root * root > t) + ((root + 1) * (root + 1) <= t)
    return root + (root * root < t)


class Lockstep:
    """Grids of several shards side by side and the same rules on one update of each of many shards."""

    def __init__(self, spec: SketchSpec, shards: np.ndarray) -> None:
        self.spec, self.shards, self.size = spec, shards, counters(spec)
        self.values = np.zeros((len(shards), self.size), np.int64)
        self.tokens, self.windows, self.updates = (np.zeros(len(shards), np.int64) for _ in range(3))

    def step(self, s: np.ndarray, at: np.ndarray, c: np.ndarray) -> None:
        spec, flat = self.spec, self.values.reshape(-1)
        place = s[:, None] * self.size + np.abs(at) - 1
        seen = flat[place]
        if spec.update == "raise_signed":
            sign = np.sign(at)
            seen = seen * sign
            level = (np.sort(seen, axis=1)[:, seen.shape[1] // 2] + c)[:, None]
            to = np.minimum(level, seen + c[:, None]) if spec.signed_rule == "bounded" else level
            flat[place] = np.where(seen < level, to, seen) * sign
        else:
            flat[place] = np.maximum(seen, (seen.min(axis=1) + c)[:, None])
        self.tokens[s] += c
        if spec.update.startswith("decay"):
            due = s[self.tokens[s] >= spec.window * (self.windows[s] + 1)]
            while len(due):
                self.windows[due] += 1
                own = self.values[due]
                self.values[due] = own - ((own > 0) & (own <= threshold(spec, self.windows[due])[:, None]))
                due = due[self.tokens[due] >= spec.window * (self.windows[due] + 1)]

    def fold(self, s: np.ndarray, at: np.ndarray, c: np.ndarray) -> None:
        """All updates of the shards numbered ``s`` (rising); rows of a shard in their order."""
        if not len(s):
            return
        self.updates += np.bincount(s, minlength=len(self.shards))
        if not self.spec.update.startswith("decay"):
            fresh = np.ones(len(s), bool)
            fresh[1:] = (s[1:] != s[:-1]) | (at[1:] != at[:-1]).any(axis=1)
            first = np.flatnonzero(fresh)
            s, at, c = s[first], at[first], np.add.reduceat(c, first)
        edges = np.concatenate([[0], np.flatnonzero(s[1:] != s[:-1]) + 1, [len(s)]])
        lengths = np.diff(edges)
        longest_first = np.argsort(-lengths, kind="stable")
        begin, left = edges[:-1][longest_first], lengths[longest_first]
        # The shards that still have a row at a step are a prefix of the list, longest first.
        steps = int(left[FEW - 1]) if len(left) >= FEW else 0
        for t in range(steps):
            rows = begin[: int(np.searchsorted(-left, -t, side="left"))] + t
            self.step(s[rows], at[rows], c[rows])
        for b, n in zip(begin.tolist(), left.tolist()):
            if n <= steps:
                break
            i = int(s[b])
            grid = Grid(self.spec, self.values[i].tolist(), int(self.tokens[i]), int(self.windows[i]))
            for own, k in zip(at[b + steps : b + n].tolist(), c[b + steps : b + n].tolist()):
                grid.update(own, k)
            self.values[i], self.tokens[i], self.windows[i] = grid.values, grid.tokens, grid.windows

    def batch(self, to: int) -> pa.RecordBatch:
        """Cells of the first ``to`` shards that are not zero, then one row of totals for each shard: cell -1, tokens as
        value, and updates and windows."""
        i, cell = np.nonzero(self.values[:to])
        zero = np.zeros(len(i), np.int64)
        columns = [np.concatenate([self.shards[i], self.shards[:to]]), np.concatenate([cell, np.full(to, -1)]), np.concatenate([self.values[i, cell], self.tokens[:to]]), np.concatenate([zero, self.updates[:to]]), np.concatenate([zero, self.windows[:to]])]
        return pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int32()), *(pa.array(x, pa.int64()) for x in columns[1:])], ["shard", "cell", "val", "updates", "windows"])


FOLDED = "shard int, cell bigint, val bigint, updates bigint, windows bigint"


def fold(spec: SketchSpec):
    """Kernel over batches of (shard, kind, x, c, at), sorted by shard, kind and sequence."""

    def work(rows: list[tuple[np.ndarray, ...]], begun: Lockstep | None) -> Lockstep:
        shard, kind, x, c, at = (np.concatenate(column) for column in zip(*rows))
        shards, s = np.unique(shard, return_inverse=True)
        if (c[kind == UPDATE] < 0).any():
            raise ValueError("a conservative update cannot take counts back")
        grids = Lockstep(spec, shards)
        if begun is not None and begun.shards[-1] == shards[0]:  # a shard cut by the end of the rows at hand goes on
            for name in ("values", "tokens", "windows", "updates"):
                getattr(grids, name)[0] = getattr(begun, name)[-1]
        cells, clocks, updates = (kind == k for k in (CELL, CLOCK, UPDATE))
        grids.values[s[cells], x[cells]] = c[cells]
        grids.windows[s[clocks]], grids.tokens[s[clocks]] = x[clocks], c[clocks]
        grids.fold(s[updates], at[updates], c[updates])
        return grids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n, begun, room = [], 0, None, max(1, LOCKSTEP_BYTES // (8 * counters(spec)))

        def parts(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, ...]]:
            """Rows of at most ``room`` shards and ``ROWS`` rows each."""
            shard, kind, x, c = (batch.column(k).to_numpy(zero_copy_only=False) for k in ("shard", "kind", "x", "c"))
            at = batch.column("at").flatten().to_numpy(zero_copy_only=False).reshape(-1, spec.d)
            new = np.flatnonzero(np.diff(shard, prepend=shard[:1] - 1))
            cuts = sorted({*range(0, len(shard), ROWS), *new[::room].tolist(), len(shard)})
            for a, b in zip(cuts, cuts[1:]):
                yield shard[a:b], kind[a:b], x[a:b], c[a:b], at[a:b]

        for batch in batches:
            for rows in parts(batch) if batch.num_rows else ():
                held.append(rows)
                n += len(rows[0])
                if n >= ROWS or sum(len(np.unique(r[0])) for r in held) >= room:
                    grids = work(held, begun)
                    if begun is not None and begun.shards[-1] != grids.shards[0]:
                        yield begun_only(begun)
                    yield grids.batch(len(grids.shards) - 1)
                    held, n, begun = [], 0, grids
        if held:
            grids = work(held, begun)
            if begun is not None and begun.shards[-1] != grids.shards[0]:
                yield begun_only(begun)
            yield grids.batch(len(grids.shards))
        elif begun is not None:
            yield begun_only(begun)

    def begun_only(grids: Lockstep) -> pa.RecordBatch:
        """The last shard alone, which turned out to have ended with its rows."""
        own = Lockstep(spec, grids.shards[-1:])
        for name in ("values", "tokens", "windows", "updates"):
            getattr(own, name)[0] = getattr(grids, name)[-1]
        return own.batch(1)

    return run


def routed(stream: DataFrame, spec: SketchSpec, seq: list[str], table: DataFrame | None = None, start: Sketch | None = None) -> DataFrame:
    """Rows of (shard, kind, x, c, at) sorted for the kernel; one shuffle of the (pre-summed) fingerprints."""
    given = spec.hash_family == "table"
    rows = with_fingerprint(stream.where("item is not null and c is not null"), spec)
    key, order = ("item" if given else FINGERPRINT), F.struct(*seq)
    own = [x for x in ("chunk",) if x in stream.columns]
    epoch = ["epoch"] if spec.update_mode == "epoch" else []
    if spec.update_mode == "token":
        rows = rows.select(*own, key, "c", order.alias("seq"))
    else:
        rows = rows.groupBy(*own, *epoch, key).agg(F.sum("c").alias("c"), F.min(order).alias("seq"))
    shard = shard_of(rows, spec)
    if spec.layout == "combine":
        shard = (shard * F.lit(spec.parts) + F.pmod(F.col(f"seq.{seq[0]}"), F.lit(spec.parts))).cast("int")
    none = F.array(*[F.lit(1).cast("bigint")] * spec.d)
    if given:
        rows = addressed(rows, spec, table).select(shard.alias("shard"), F.lit(UPDATE).alias("kind"), F.lit(0).cast("bigint").alias("x"), F.col("c").cast("bigint").alias("c"), "seq", *epoch, "at")
    else:
        rows = rows.select(shard.alias("shard"), F.lit(UPDATE).alias("kind"), F.col(key).alias("x"), F.col("c").cast("bigint").alias("c"), "seq", *epoch)
    if start is not None:
        number = F.col("col") if spec.family == "flat" else F.col("row") * F.lit(spec.width).cast("bigint") + F.col("col")
        cells = start.cells.select("shard", F.lit(CELL).alias("kind"), number.alias("x"), F.col("val").alias("c"))
        clocks = start.clocks.select("shard", F.lit(CLOCK).alias("kind"), F.col("windows").alias("x"), F.col("tokens").alias("c"))
        begun = cells.unionByName(clocks)
        rows = rows.unionByName(begun.withColumn("at", none) if given else begun, allowMissingColumns=True)
    dealt = rows.repartition("shard").sortWithinPartitions("shard", "kind", *epoch, "seq")
    if given:
        return dealt.select("shard", "kind", "x", "c", "at")
    return dealt.withColumnRenamed("x", FINGERPRINT).select("shard", "kind", F.col(FINGERPRINT).alias("x"), "c", cell_numbers(spec).alias("at"))


def build_sequential(stream: DataFrame, spec: SketchSpec, seq: list[str], table: DataFrame | None = None, start: Sketch | None = None) -> Sketch:
    """Fold the stream in the order of ``seq`` (which must have no ties); ``start`` is a sketch to go on from, whose
    cells and clocks are shuffled to their shards' tasks."""
    out = routed(stream, spec, seq, table, start).mapInArrow(fold(spec), FOLDED)
    cells = out.where("cell >= 0").select("shard", *located(spec), "val")
    clocks = out.where("cell < 0").select("shard", F.col("val").alias("tokens"), "windows", "updates")
    totals = clocks.agg(F.coalesce(F.sum("tokens"), F.lit(0)).alias("n_tokens"), F.coalesce(F.sum("updates"), F.lit(0)).alias("n_updates"), F.coalesce(F.sum("windows"), F.lit(0)).alias("windows_closed"))
    if spec.layout == "combine":
        cells = cells.groupBy(F.expr(f"cast(shard div {spec.parts} as int)").alias("shard"), "row", "col").agg(F.sum("val").alias("val"))
        clocks = None  # each part has its own
    return Sketch(spec, cells, totals, None if clocks is None else clocks.select("shard", "tokens", "windows"))
