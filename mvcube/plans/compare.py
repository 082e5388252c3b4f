"""Quality of cubes built by several methods over the same records, without a row for each record and cell.

Where no dimension overlaps, a record is in one cell of each cuboid, and its cluster there follows from its features and from
tables of clusters.  So all methods share one table of blocks of records (cell of the base, features packed as bytes), and a
pass over it labels the records in all cuboids at once and returns sums by cluster.  Clusters, meta-points and selections of a
level are worked out on the driver from these sums; methods that wait for sums at the same time get them from one pass.  The
tables are bounded by ``LIMIT``; other cubes are built by ``build.full``.
"""

from __future__ import annotations

from collections.abc import Generator, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators import base as B
from mvcube.operators import kmeans as K
from mvcube.operators import lattice, select
from mvcube.plans import build
from mvcube.plans.store import persist, shared_path

#: Numbers that the centres of all clusters of one method may have, to be kept on the driver and sent to each task.
LIMIT = 2_000_000
#: Numbers of features that a task packs, and at most labels, at a time.
BLOCK = 1 << 21


@dataclass
class Clusters:
    """Clusters of a cuboid, sorted by cell and number, and how records find theirs.

    A record goes to the nearest centre of its cell; in a cell of ``ranks``, to the place of its id; with ``part``, to its random
    part; with ``support`` (a parent's mask for each cell), where ``to`` sends its cluster in that cuboid, or to the nearest if -1.
    """

    centre: np.ndarray
    owner: np.ndarray
    cid: np.ndarray
    ranks: dict[int, np.ndarray] = field(default_factory=dict)
    part: bool = False
    support: np.ndarray | None = None
    to: dict[int, np.ndarray] = field(default_factory=dict)
    n: np.ndarray | None = None
    ls: np.ndarray | None = None
    ss: np.ndarray | None = None
    q: np.ndarray | None = None
    radius: np.ndarray | None = None
    loose: np.ndarray | None = None
    middle: np.ndarray | None = None

    def slots(self, cell: int) -> tuple[int, int]:
        lo, hi = np.searchsorted(self.owner, [cell, cell + 1])
        return int(lo), int(hi)

    def measured(self, sums: dict[str, np.ndarray], reach: np.ndarray, own: np.ndarray, k: int, radius: str) -> None:
        """Takes sums, and from them the radius, quality and loose points that the level above starts from."""
        self.n, self.ls, self.ss = sums["n"], sums["ls"], sums["ss"]
        size = np.maximum(self.n, 1)
        spread = self.ss - 2 * (self.ls * self.centre).sum(axis=1) + self.n * (self.centre * self.centre).sum(axis=1)
        rms, mean = np.sqrt(np.maximum(0.0, spread) / size), reach / size
        self.q = np.where(own, mean, np.minimum(mean, rms))
        self.radius = {"mean": self.q, "rms": rms}[radius]
        cells = int(self.owner.max(initial=-1)) + 1
        widest, parts = np.zeros(cells), np.bincount(self.owner[self.n > 0], minlength=cells)
        np.maximum.at(widest, self.owner, self.n)
        self.loose = (widest[self.owner] == 1) & (rms == 0) & (parts[self.owner] <= k)


@dataclass
class Block:
    """Records of one cell of the base, sorted by id: ids and random parts where they are needed, features, and beside them their
    squares added up and a one."""

    base: int
    rid: np.ndarray | None
    part: np.ndarray | None
    wide: np.ndarray

    @property
    def x(self) -> np.ndarray:
        return self.wide[:, :-2]


@dataclass
class Placed:
    """Cluster of each record of a block, counted from the first of the cell, its squared distance, and whether the record's own
    features decided (None: all did)."""

    at: np.ndarray
    far: np.ndarray
    own: np.ndarray | None = None


def _nearest(far: np.ndarray) -> np.ndarray:
    at, best = np.zeros(far.shape[1], np.int64), far[0].copy()
    for j in range(1, len(far)):
        np.copyto(at, j, where=far[j] < best)
        np.minimum(best, far[j], out=best)
    return at


def _distances(block: Block, c: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Distance of each record to its centre, which may lie off the grid: where squares nearly cancel, from the differences."""
    squares = (c * c).sum(axis=1)[at] + block.wide[:, -2]
    far = ((-2 * c) @ block.x.T)[at, np.arange(len(at))] + squares
    close = np.flatnonzero(far <= 1e-4 * squares)
    far[close] = np.square(block.x[close] - c[at[close]]).sum(axis=1)
    return np.sqrt(far)


def _placed(cube: dict[int, Clusters], mask: int, block: Block, cell_of: dict[int, np.ndarray], memo: dict[int, Placed]) -> Placed:
    c = cube[mask]
    if id(c) in memo:
        return memo[id(c)]
    cell = int(cell_of[mask][block.base])
    lo, hi = c.slots(cell)
    near = c.centre[lo:hi]
    far = (-2 * near) @ block.x.T  # squared distances, less the records' own squares
    far += (near * near).sum(axis=1)[:, None]
    own = None
    if c.part:
        at = block.part
    elif cell in c.ranks:
        at = np.searchsorted(c.ranks[cell], block.rid)
    elif c.support is None:
        at = _nearest(far)
    else:
        parent = int(c.support[cell])
        first = cube[parent].slots(int(cell_of[parent][block.base]))[0]
        at = c.to[parent][first + _placed(cube, parent, block, cell_of, memo).at]
        own = at < 0
        at = np.where(own, _nearest(far), at - lo) if own.any() else at - lo
    found = Placed(at, np.maximum(0.0, far[at, np.arange(len(at))] + block.wide[:, -2]), own)
    memo[id(c)] = found
    return found


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    held, size = [], 0
    for b in batches:
        held, size = [*held, b], size + len(b.column("f").flatten())
        if size >= BLOCK:
            yield pa.Table.from_batches(held)
            held, size = [], 0
    if held:
        yield pa.Table.from_batches(held)


def _packed(rows: DataFrame, names: list[str]) -> DataFrame:
    """rows (names, rid, part, f) -> blocks of one cell's records sorted by id: names, n, width, kind, and rid, part and f as bytes.

    The whole numbers of f take the least bytes that hold them, which ``kind`` tells.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _chunks(batches):
            if not len(t):
                continue
            f = t.column("f").combine_chunks()
            f = pa.concat_arrays(f.chunks) if isinstance(f, pa.ChunkedArray) else f
            lengths = pc.list_value_length(f)
            width = lengths[0].as_py()
            if pc.min(lengths).as_py() != pc.max(lengths).as_py() or f.null_count or f.flatten().null_count:
                raise ValueError("feature vectors differ in length or hold nulls")
            x = f.flatten().to_numpy(zero_copy_only=False).reshape(len(t), width)
            rid, part = t.column("rid").to_numpy(), t.column("part").to_numpy().astype(np.int32)
            coded = [t.column(n).combine_chunks().dictionary_encode() for n in names]
            coded = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in coded]
            codes = [c.indices.to_numpy() for c in coded]
            order = np.lexsort((rid, *codes))
            turns = np.zeros(len(order), bool)
            turns[0] = True
            for c in codes:
                turns[1:] |= np.diff(c[order]) != 0
            edges = np.flatnonzero(turns)
            out = []
            for lo, hi in zip(edges, [*edges[1:], len(order)], strict=True):
                at = order[lo:hi]
                y = x[at]
                kind = max((np.min_scalar_type(v) for v in (int(y.min(initial=0)), -1 - int(y.max(initial=0)))), key=lambda k: k.itemsize)
                kind = np.dtype(f"i{kind.itemsize}")
                out.append((*[c.dictionary[int(codes[i][at[0]])].as_py() for i, c in enumerate(coded)], len(at), width, kind.str, rid[at].astype("<i8").tobytes(), part[at].astype("<i4").tobytes(), y.astype(kind).tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array(v) if i < len(names) else pa.array(v, k) for i, (v, k) in enumerate(zip(zip(*out, strict=True), [None] * len(names) + [pa.int32(), pa.int32(), pa.string(), pa.binary(), pa.binary(), pa.binary()], strict=True))], [*names, "n", "width", "kind", "rid", "part", "f"])

    return rows.select(*names, "rid", "part", "f").mapInArrow(run, ", ".join([*(f"`{n}` string" for n in names), "n int, width int, kind string, rid binary, part binary, f binary"]))


def _blocks(batches: Iterator[pa.RecordBatch], names: list[str], places: dict[tuple[str, ...], int]) -> Iterator[Block]:
    for b in batches:
        ids = [b.column(c) if c in b.schema.names else [None] * len(b) for c in ("rid", "part")]
        for row in zip(*(b.column(c).to_pylist() for c in (*names, "n", "width", "kind")), b.column("f"), *ids, strict=True):
            *cell, n, width, kind, f, rid, part = row
            wide = np.ones((n, width + 2))
            x = wide[:, :width]
            x[:] = np.frombuffer(f.as_buffer(), kind).reshape(n, width)
            wide[:, width] = np.einsum("ij,ij->i", x, x)
            yield Block(places[tuple(cell)], rid and np.frombuffer(rid.as_buffer(), "<i8"), part and np.frombuffer(part.as_buffer(), "<i4"), wide)


class Comparison:
    """The shared table of one set of records and the passes over it."""

    def __init__(self, table: DataFrame, width: int, bases: list[tuple[str, ...]], sizes: list[int], spec: build.CubeSpec):
        self.table, self.width, self.spec, self.d = table, width, spec, len(spec.dims)
        self.top = (1 << self.d) - 1
        self.places = {cell: i for i, cell in enumerate(bases)}
        self.names: dict[int, list[tuple[str, ...]]] = {}
        self.cell_of: dict[int, np.ndarray] = {}
        for m in range(1 << self.d):
            shown = [tuple(v if m >> i & 1 else B.ALL for i, v in enumerate(cell)) for cell in bases]
            self.names[m] = sorted(set(shown))
            place = {cell: i for i, cell in enumerate(self.names[m])}
            self.cell_of[m] = np.array([place[cell] for cell in shown], np.int64)
        self.sizes = {m: np.bincount(self.cell_of[m], sizes).astype(np.int64) for m in self.names}
        self.cards = [len({cell[i] for cell in bases}) for i in range(self.d)]

    def scan(self, todo: list[tuple[dict[int, Clusters], int]], every: bool = False) -> list[dict[str, np.ndarray]]:
        """Of each (cube, mask), by cluster: n, ls, ss, d (summed distance of the records that their own features placed, or of
        every record) and, where the cluster has a ``middle``, e (summed distance to it)."""
        width, cell_of = self.width, self.cell_of
        each = {id(cube[m]): (cube, m) for cube, m in todo}  # cubes share their bases
        starts = dict(zip(each, np.cumsum([0, *(len(cube[m].centre) for cube, m in each.values())]).tolist(), strict=False))
        size, asked, how = sum(len(cube[m].centre) for cube, m in each.values()), [(*pair, starts[i]) for i, pair in each.items()], (self.spec.names, self.places)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            n, ls, ss, d, e = np.zeros(size), np.zeros((size, 0 if every else width)), np.zeros(size), np.zeros(size), np.zeros(size)
            for block in _blocks(batches, *how):
                memo: dict[int, Placed] = {}
                for cube, mask, start in asked:
                    c, p = cube[mask], _placed(cube, mask, block, cell_of, memo)
                    lo, hi = c.slots(int(cell_of[mask][block.base]))
                    mine, far = slice(start + lo, start + hi), np.sqrt(p.far)
                    if every:
                        n[mine] += np.bincount(p.at, minlength=hi - lo)
                        e[mine] += np.bincount(p.at, _distances(block, c.middle[lo:hi], p.at), hi - lo)
                    else:
                        added = (p.at == np.arange(hi - lo)[:, None]).astype(np.float64) @ block.wide
                        ls[mine] += added[:, :-2]
                        ss[mine] += added[:, -2]
                        n[mine] += added[:, -1]
                        far = far if p.own is None else far * p.own
                    d[mine] += np.bincount(p.at, far, hi - lo)
            used = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(n[used].astype(np.int64)), pa.array(list(ls[used].astype(np.int64)), pa.list_(pa.int64())), pa.array(ss[used].astype(np.int64)), pa.array(d[used]), pa.array(e[used])], ["slot", "n", "ls", "ss", "d", "e"])

        held = [c for cube, _ in todo for c in cube.values()]
        extra = [*["rid"] * any(c.ranks for c in held), *["part"] * any(c.part for c in held)]
        rows = self.table.select(*self.spec.names, "n", "width", "kind", "f", *extra).mapInArrow(run, "slot long, n long, ls array<long>, ss long, d double, e double")
        added = rows.groupBy("slot").agg(*[F.sum(c).alias(c) for c in ("n", "ss", "d", "e")], *[F.sum(F.col("ls")[i]).alias(f"ls{i}") for i in range(0 if every else width)]).toPandas()
        out = []
        for cube, mask in todo:
            start, held = starts[id(cube[mask])], len(cube[mask].centre)
            mine = added[(added["slot"] >= start) & (added["slot"] < start + held)]
            at, sums = mine["slot"].to_numpy() - start, {c: np.zeros(held) for c in ("n", "ss", "d", "e")}
            for c in sums:
                sums[c][at] = mine[c].to_numpy(np.float64)
            sums["ls"] = np.zeros((held, width))
            if not every:
                sums["ls"][at] = mine[[f"ls{i}" for i in range(width)]].to_numpy(np.float64)
            out.append(sums)
        return out

    def together(self, jobs: list[Generator]) -> list[dict[int, Clusters]]:
        """What the jobs return; they yield lists of (cube, mask) and are sent the sums, all that they want at a time from one pass."""
        out, wanted = [{}] * len(jobs), {}

        def step(i: int, sums: list | None) -> None:
            wanted.pop(i, None)
            try:
                wanted[i] = jobs[i].send(sums)
            except StopIteration as end:
                out[i] = end.value

        for i in range(len(jobs)):
            step(i, None)
        while wanted:
            asked = list(wanted.items())
            sums = iter(self.scan([pair for _, pairs in asked for pair in pairs]))
            for i, pairs in asked:
                step(i, [next(sums) for _ in pairs])
        return out

    def first(self, masks: list[int]) -> dict[int, Clusters]:
        """The k records of smallest id of every cell as centres."""
        k, how = self.spec.k, (self.spec.names, self.places)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            best: dict[int, tuple[np.ndarray, np.ndarray]] = {}
            for b in _blocks(batches, *how):
                ids, rows = b.rid[:k], b.x[:k]
                if b.base in best:
                    ids, rows = np.concatenate([best[b.base][0], ids]), np.concatenate([best[b.base][1], rows])
                keep = np.argsort(ids, kind="stable")[:k]
                best[b.base] = ids[keep], rows[keep]
            got = [(cell, int(i), v.astype(np.int64)) for cell, (ids, rows) in best.items() for i, v in zip(ids, rows, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array([g[0] for g in got], pa.int32()), pa.array([g[1] for g in got], pa.int64()), pa.array([g[2] for g in got], pa.list_(pa.int64()))], ["cell", "pid", "f"])

        found = sorted((r["cell"], p["pid"], p["f"]) for r in K._smallest(self.table.mapInArrow(run, "cell int, pid long, f array<long>"), ["cell"], k).collect() for p in r["s"])
        out = {}
        for m in masks:
            mine: list[list] = [[] for _ in self.names[m]]
            for cell, pid, f in found:
                mine[self.cell_of[m][cell]].append((pid, f))
            kept = [sorted(points)[:k] for points in mine]
            flat = [(cell, j, f) for cell, points in enumerate(kept) for j, (_, f) in enumerate(points)]
            ranks = {cell: np.array([p for p, _ in points], np.int64) for cell, points in enumerate(kept) if self.sizes[m][cell] <= k}
            out[m] = Clusters(np.array([f for *_, f in flat], np.float64), np.array([c for c, *_ in flat]), np.array([j for _, j, _ in flat]), ranks)
        return out

    def lloyd(self, masks: list[int]) -> dict[int, Clusters]:
        """The maths of ``kmeans.lloyd`` in all cells of all ``masks`` at once; a cuboid that has come to rest is not scanned again."""
        cube = self.first(masks)
        sums = dict(zip(masks, self.scan([(cube, m) for m in masks]), strict=True))
        moving = masks
        for _ in range(self.spec.max_iter):
            fresh = {m: _recentred(cube[m].centre, sums[m]) for m in moving}
            moving = [m for m in moving if not np.array_equal(fresh[m], cube[m].centre)]
            if not moving:
                break
            for m in moving:
                cube[m].centre = fresh[m]
            sums |= dict(zip(moving, self.scan([(cube, m) for m in moving]), strict=True))
        for m in masks:
            cube[m].measured(sums[m], sums[m]["d"], np.ones(len(cube[m].cid), bool), self.spec.k, self.spec.radius)
        return cube

    def random(self) -> Generator:
        cube = {}
        for m, cells in self.names.items():
            size = len(cells) * self.spec.k
            cube[m] = Clusters(np.zeros((size, self.width)), np.repeat(np.arange(len(cells)), self.spec.k), np.tile(np.arange(self.spec.k), len(cells)), part=True)
        for m, sums in zip(cube, (yield [(cube, m) for m in cube]), strict=True):
            cube[m].centre = _recentred(cube[m].centre, sums)
            cube[m].n, cube[m].ls = sums["n"], sums["ls"]
        return cube

    def chosen(self, cube: dict[int, Clusters], mask: int, selection: str) -> np.ndarray:
        """The supporting cuboid of each cell of ``mask``, as ``select.static`` and ``select.scored`` choose it."""
        if selection == "static":
            return np.full(len(self.names[mask]), select.static_choice(mask, self.cards))
        ranked: list[list] = [[] for _ in self.names[mask]]
        for p in lattice.parents(mask, self.d):
            c = cube[p]
            cells = len(self.names[p])
            n = np.bincount(c.owner, c.n, cells)
            q = np.bincount(c.owner, c.q * c.n, cells) / n
            below, at = np.zeros(cells, np.int64), self.cell_of[p]
            below[at] = self.cell_of[mask]
            count = np.bincount(below, minlength=len(self.names[mask]))
            root = np.sqrt(n)
            factor = count if selection == "fewest" else np.bincount(below, q * root, len(count)) / np.bincount(below, root, len(count))
            for cell in np.unique(below):
                ranked[cell].append((float(factor[cell]), self.cards[(p ^ mask).bit_length() - 1], p))
        return np.array([min(options)[2] for options in ranked])

    def level(self, cube: dict[int, Clusters], mask: int, spec: build.CubeSpec) -> tuple[Clusters, np.ndarray, np.ndarray]:
        """(clusters of the meta-points, summed reach of the members of closed ones, whether these are all single points)."""
        support = self.chosen(cube, mask, spec.selection)
        names, to = self.names[mask], {int(p): np.full(len(cube[int(p)].centre), -1) for p in np.unique(support)}
        below = {p: np.zeros(len(self.names[p]), np.int64) for p in to}
        for p in to:
            below[p][self.cell_of[p]] = self.cell_of[mask]
        out: list[tuple] = []
        for cell in range(len(names)):
            p = int(support[cell])
            c = cube[p]
            mine = [j for j in np.flatnonzero(below[p][c.owner] == cell) if c.n[j] > 0]
            mine.sort(key=lambda j: "|".join([str(p), *self.names[p][c.owner[j]], str(c.cid[j]).zfill(6)]))
            x, n = c.centre[mine], c.n[mine]
            centre, label, _ = (x, np.arange(len(x)), 0) if len(x) <= spec.k else K.lloyd(x, np.arange(len(x)), spec.k, spec.max_iter, spec.init, n if spec.weight == "count" else None, spec.seed)
            near, second, gap = K.two_nearest_at(x, centre, label)
            radius, loose = c.radius[mine], c.loose[mine]
            opened = _released(near, second, gap, radius, spec) & ~loose if spec.aggregator == "partial" else np.zeros(len(x), bool)
            start = len(out)
            used = np.unique(label)
            for j in used:
                at = (label == j) & ~opened
                out.append((cell, int(j), centre[j], float((n * np.where(loose, near, near + radius))[at].sum()), bool(loose[at].all())))
            to[p][mine] = np.where(opened, -1, start + np.searchsorted(used, label))
        made = Clusters(np.array([o[2] for o in out]), np.array([o[0] for o in out]), np.array([o[1] for o in out]))
        if spec.aggregator in ("metapoint", "partial"):
            made.support, made.to = support, to
        return made, np.array([o[3] for o in out]), np.array([o[4] for o in out])

    def built(self, base: Clusters, spec: build.CubeSpec) -> Generator:
        cube = {self.top: base}
        for masks in lattice.by_level(self.d)[1:]:
            closed = {}
            for m in masks:
                cube[m], *closed[m] = self.level(cube, m, spec)
            todo = [(cube, m) for m in masks]
            if spec.aggregator == "metapoint":
                for m in masks:
                    sums = self.added(cube, m)
                    cube[m].measured(sums, *closed[m], spec.k, spec.radius)
                continue
            sums = yield todo
            for _ in range(spec.rounds if spec.aggregator == "full_reassign" else 0):
                fresh = [_recentred(cube[m].centre, s) for m, s in zip(masks, sums, strict=True)]
                if all(np.array_equal(cube[m].centre, c) for m, c in zip(masks, fresh, strict=True)):
                    break  # further rounds would repeat this one
                for m, c in zip(masks, fresh, strict=True):
                    cube[m].centre = c
                sums = yield todo
            for m, s in zip(masks, sums, strict=True):
                reach, own = closed[m] if spec.aggregator == "partial" else (0.0, np.ones(len(cube[m].cid), bool))
                cube[m].measured(s, s["d"] + reach, own, spec.k, spec.radius)
        return cube

    def added(self, cube: dict[int, Clusters], mask: int) -> dict[str, np.ndarray]:
        """Sums of clusters whose members all follow their meta-points."""
        c = cube[mask]
        sums = {"n": np.zeros(len(c.centre)), "ss": np.zeros(len(c.centre)), "ls": np.zeros(c.centre.shape)}
        for p, to in c.to.items():
            s = np.flatnonzero(to >= 0)
            for name in sums:
                np.add.at(sums[name], to[s], getattr(cube[p], name)[s])
        return sums

    def qualities(self, cubes: list[dict[int, Clusters]], exponent: float = 0.5) -> list[dict[str, float]]:
        """cells, q_stored and q_mean of every cube, from one pass."""
        todo = [(cube, m) for cube in cubes for m in self.names]
        for cube, m in todo:
            cube[m].middle = cube[m].ls / np.maximum(cube[m].n, 1)[:, None]
        out, sums = [], iter(self.scan(todo, every=True))
        for cube in cubes:
            n, d, e = [], [], []
            for m, cells in self.names.items():
                s, owner = next(sums), cube[m].owner
                for total, c in ((n, "n"), (d, "d"), (e, "e")):
                    total.extend(np.bincount(owner, s[c], len(cells)))
            size = np.array(n)
            w = size**exponent
            out.append({"cells": len(n), "q_stored": float((np.array(d) / size * w).sum() / w.sum()), "q_mean": float((np.array(e) / size * w).sum() / w.sum())})
        return out


def _recentred(centre: np.ndarray, sums: dict[str, np.ndarray]) -> np.ndarray:
    n = sums["n"][:, None]
    return np.where(n > 0, K.to_grid(sums["ls"] / np.maximum(n, 1)), centre)


def _released(d1: np.ndarray, d2: np.ndarray, gap: np.ndarray, radius: np.ndarray, spec: build.CubeSpec) -> np.ndarray:
    """``aggregate.release`` over arrays."""
    if spec.lam == float("-inf"):
        return np.ones(len(d1), bool)
    fit = (radius > 0) & np.isfinite(d2)
    d2, gap, r = np.where(fit, d2, 0.0), np.where(fit, gap, 0.0), np.where(fit, radius, 1.0)
    beyond = d1 + r - (d1 + d2) / 2
    if spec.criterion == "projected":
        beyond = (d1 * d1 - d2 * d2 + gap * gap) / (2 * np.maximum(gap, 1e-9)) + r - gap / 2
    return fit & (beyond / (2 * r) > spec.lam)


def _fits(specs: list[build.CubeSpec]) -> bool:
    shared = {(tuple(s.dims), s.k, s.max_iter, s.seed, s.radius) for s in specs if not callable(s.k)}
    return len(shared) == 1 and all(
        not callable(s.k) and not any(x.overlapping for x in s.dims) and s.min_count == 1 and s.init == "first" and s.clusterer == "kmeans" and s.radius in ("mean", "rms")
        and s.selection in ("static", "fewest", "quality") and s.aggregator != "ensemble" for s in specs
    )


def prepared(records: DataFrame, feats: DataFrame, specs: list[build.CubeSpec]) -> Comparison | None:
    """The shared table of blocks of records; None where cubes need the general form."""
    if not specs or not _fits(specs):
        return None
    spec = specs[0]
    names = spec.names
    part = F.pmod(F.xxhash64("rid", F.lit(spec.seed)), F.lit(spec.k)).cast("int")
    rows = B.expand_sds(records, spec.dims).distinct().join(feats.select("rid", "f"), "rid").withColumn("part", part)
    blocks = persist(_packed(rows, names), shared_path(records.sparkSession, "compare"))
    low, width = blocks.agg(F.min("width"), F.max("width")).first()
    if not width:
        return None
    if low != width:
        raise ValueError("feature vectors differ in length")
    most = LIMIT // ((1 << len(names)) * spec.k * width)
    found = sorted(tuple(r) for r in blocks.groupBy(*names).agg(F.sum("n").alias("n")).limit(most + 1).collect())
    if len(found) > most or _repeated(blocks):
        return None
    return Comparison(blocks, width, [r[:-1] for r in found], [r[-1] for r in found], spec)


def _repeated(blocks: DataFrame) -> bool:
    """Whether a record is there more than once."""

    def ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rid in b.column("rid"):
                yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(rid.as_buffer(), "<i8"))], ["rid"])

    return bool(blocks.select("rid").mapInArrow(ids, "rid long").groupBy("rid").count().where("count > 1").limit(1).count())


def compared(records: DataFrame, feats: DataFrame, specs: list[build.CubeSpec]) -> list[dict[str, float]]:
    """cells, q_stored and q_mean of the cube of each spec."""
    how = prepared(records, feats, specs)
    if how is None:
        return [build.full(records, feats, s).quality().first().asDict() for s in specs]
    alone = any(s.aggregator == "independent" for s in specs)
    ground = how.lloyd([*reversed(how.names)] if alone else [how.top]) if any(s.aggregator != "random" for s in specs) else {}
    rest = [s for s in specs if s.aggregator != "independent"]
    made = iter(how.together([how.random() if s.aggregator == "random" else how.built(ground[how.top], s) for s in rest]))
    return how.qualities([ground if s.aggregator == "independent" else next(made) for s in specs])
