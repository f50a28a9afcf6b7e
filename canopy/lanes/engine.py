"""Strategies: in which order, and by which lane, the tables of a batch of pairs are filled."""

from __future__ import annotations

from concurrent.futures import Executor, ThreadPoolExecutor
from contextlib import nullcontext
from dataclasses import dataclass

import numpy as np

from canopy.costmodel import TILE_COLUMNS, TILE_ROWS, MachineProfile, Thresholds, assign, t_packed
from canopy.costs import CostModel
from canopy.lanes import alike, chosen, single, stacked
from canopy.lanes import packed as pk
from canopy.lanes.leaves import leaves
from canopy.lanes.pair import Batch
from canopy.model import Tree

LANES = ("leaves", "scalar", "packed", "wave", "sweep", "tiles")
STRATEGIES = ("keyroot_seq", "strategy_seq", "global_wave", "graph_ordered", "level_naive", "level_adaptive", "level_adaptive_cpu")


@dataclass(frozen=True)
class Options:
    strategy: str = "level_adaptive"
    lanes: tuple[str, ...] | None = None
    thresholds: Thresholds | MachineProfile | None = None  # fixed sizes, or a measured machine whose times decide
    budget_bytes: int | None = None
    direction: str = "right"  # right, left or auto
    stripe: int | None = None
    cores: int = 1  # threads of level_adaptive_cpu
    tile: tuple[int, int] = (TILE_ROWS, TILE_COLUMNS)


def dependency_edges(x: Tree, y: Tree) -> list[tuple[int, int, int, int]]:
    """(k, l, k', l') for every table (k, l) that reads distances written by table (k', l').

    A cell off the two spines reads the distance of its two nodes, which their owners' table has written.
    """
    edges = []
    for k in x.keyroots.tolist():
        own_x = np.unique(x.owner[k : k + int(x.sizes[k])])
        for l in y.keyroots.tolist():  # noqa: E741
            own_y = np.unique(y.owner[l : l + int(y.sizes[l])])
            edges += [(k, l, p, q) for p in own_x.tolist() for q in own_y.tolist() if (p, q) != (k, l)]
    return edges


def last_level(tables: np.ndarray) -> int:
    """Number of levels."""
    return int(tables[5].max(initial=-1)) + 1


def _lists_win(machine: MachineProfile | Thresholds, lanes: tuple[str, ...], lane: str, part: np.ndarray) -> bool:
    """Whether a chunk is done sooner table by table on lists than in its lane, which was chosen for the whole level: a small budget leaves little to share steps."""
    if isinstance(machine, Thresholds) or "scalar" not in lanes:
        return False
    r, c = part[3].astype(float), part[4].astype(float)
    cells = float((r * c).sum())
    own = t_packed(float(r.max()), cells, machine.packed_step, machine.packed_cell) if lane == "packed" else float(machine.alone(lane, r[:1], cells / r[:1])[0])
    return len(set(part[0].tolist())) * machine.scalar_table + cells * machine.scalar_cell < own  # one start for a pair's tables


def _on_lists(batch: Batch, tables: np.ndarray) -> None:
    """Tables of one level, one at a time: a pair's by one program, if they are worth bringing its distances into lists, else each by itself."""
    tables = tables[:, np.argsort(tables[0], kind="stable")]
    for mine in np.split(tables, np.flatnonzero(np.diff(tables[0])) + 1, axis=1):
        p = int(mine[0, 0])
        if batch.nx[p] * batch.ny[p] > 4 * (mine[3] * mine[4]).sum():
            for t in mine.T:
                single.scalar(batch, t)
            continue
        s = single.Sequential(batch, p)
        s.read()
        for k, l in mine[1:3].T.tolist():  # noqa: E741
            s.table(k, l)
        s.write()


def _levels(batch: Batch, tables: np.ndarray, options: Options, pool: Executor | None = None) -> None:
    """Level after level; in each, every table goes to the lane that its size calls for.  With a pool, a level's work is dealt over its threads."""
    lanes = options.lanes or LANES
    th = options.thresholds or MachineProfile()
    budget = options.budget_bytes // 8 if options.budget_bytes else None
    cores = options.cores if pool else 1
    each = pool.map if pool else map
    run = {
        "scalar": single.scalar, "sweep": single.sweep, "wave": lambda b, t: single.wave(b, t, options.stripe), "tiles": lambda b, t: single.tiles(b, t, pool, *options.tile),
    }
    many = {"sweep": stacked.sweep, "wave": lambda b, t: stacked.wave(b, t, options.stripe)}
    if lanes == ("scalar",):
        alike.scalars(batch, tables)
        batch.counters.add("scalar", tables[3], tables[4])
        batch.counters.barriers += last_level(tables)
        return
    last = last_level(tables) - 1
    if "leaves" in lanes and lanes != ("leaves",):
        # tables of one row or column depend on nothing and need no tables
        small = (tables[3] == 1) | (tables[4] == 1)
        leaves(batch)
        batch.counters.add("leaves", tables[3, small], tables[4, small])
        tables, lanes = tables[:, ~small], tuple(x for x in lanes if x != "leaves")
    for depth in range(last + 1):
        level = tables[:, tables[5] == depth]
        brief = []  # chunks for lists
        lane_of = th.lanes(level[3], level[4], lanes) if isinstance(th, Thresholds) else assign(th, level[3], level[4], lanes, cores)
        for lane in lanes:
            mine = level[:, lane_of == lane]
            if not mine.shape[1]:
                continue
            shared = lane == "packed" or lane in many
            parts = []
            for part in pk.chunks(mine, budget) if lane == "packed" else stacked.stacks(mine, budget and budget // cores) if shared else [mine]:
                (brief if budget and shared and _lists_win(th, lanes, lane, part) else parts).append(part)
            if not parts:
                continue
            batch.counters.add(lane, *np.concatenate([part[3:5] for part in parts], axis=1))
            if lane == "packed":
                for part in parts:
                    shares = [part[:, g::cores] for g in range(min(cores, part.shape[1]))]
                    done = list(each(lambda t: pk.packed(batch, t), shares))
                    batch.counters.steps += max(rows for rows, _ in done)
                    batch.counters.peak_cells = max(batch.counters.peak_cells, sum(cells for _, cells in done))
            elif lane == "tiles":  # the pool works inside a table
                one = (mine[3] <= options.tile[0]) & (mine[4] <= options.tile[1])  # a table of one tile is swept
                for part in stacked.stacks(mine[:, one], budget):
                    stacked.sweep(batch, part)
                    batch.counters.barriers += part.shape[1]
                for t in mine[:, ~one].T:
                    run[lane](batch, t)
            elif lane in many:
                list(each(lambda t, f=run[lane], g=many[lane]: g(batch, t) if t.shape[1] > 1 else f(batch, t[:, 0]), parts))
            else:
                list(each(lambda t, f=run[lane]: f(batch, t), mine.T))
        if brief:
            mine = np.concatenate(brief, axis=1)
            batch.counters.add("scalar", mine[3], mine[4])
            _on_lists(batch, mine)
        batch.counters.barriers += 1


def _sequential(batch: Batch, tables: np.ndarray) -> None:
    """Pairs one after the other; in a pair keyroots from the last to the first, as an inner subtree comes after its root in preorder."""
    for p in range(len(batch.pairs)):
        single.program(batch, p)
    batch.counters.add("scalar", tables[3], tables[4])


def _fronts(x: Tree, y: Tree) -> tuple[int, list[list[tuple[int, int]]]]:
    """(edges, tables front by front) of the dependency graph: a table is released when all that it waits for are done."""
    waits = {(k, l): set() for k in x.keyroots.tolist() for l in y.keyroots.tolist()}
    feeds: dict[tuple[int, int], list[tuple[int, int]]] = {key: [] for key in waits}
    edges = dependency_edges(x, y)
    for k, l, dk, dl in edges:  # noqa: E741
        waits[k, l].add((dk, dl))
        feeds[dk, dl].append((k, l))
    out, front = [], [key for key, w in waits.items() if not w]
    while front:
        out.append(front)
        after = []
        for key in front:
            for f in feeds[key]:
                waits[f].discard(key)
                if not waits[f]:
                    after.append(f)
        front = after
    return len(edges), out


def _graph(batch: Batch, tables: np.ndarray) -> None:
    """Build the dependency graph of every pair of shapes - labels have no part in it - and release tables front by front."""
    known: dict[tuple[bytes, bytes], tuple[int, list[list[tuple[int, int]]]]] = {}
    for members in alike.groups(batch.pairs):
        x, y = batch.pairs[members[0]]
        shape = x.sizes.tobytes(), y.sizes.tobytes()
        if shape not in known:
            known[shape] = _fronts(x, y)
        edges, fronts = known[shape]
        for s in alike.programs(batch, members):
            for front in fronts:
                for k, l in front:  # noqa: E741
                    s.table(k, l)
            s.write()
        batch.counters.edges += edges * len(members)
        batch.counters.barriers += len(fronts) * len(members)
    batch.counters.add("scalar", tables[3], tables[4])


def oriented(x: Tree, y: Tree, direction: str) -> tuple[Tree, Tree, bool]:
    """The pair as it is or mirrored: both have the same distance, not the same work."""
    if direction == "right":
        return x, y, False
    a, b = x.mirrored(), y.mirrored()
    if direction == "left" or a.work * b.work < x.work * y.work:
        return a, b, True
    return x, y, False


def run(pairs: list[tuple[Tree, Tree]], cost: CostModel | None = None, options: Options = Options()) -> Batch:
    """Distances of all pairs; read them with ``batch.distance(p)`` or ``batch.matrix(p)``."""
    if options.strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {options.strategy!r}; there are {STRATEGIES}")
    if any(x.n == 0 or y.n == 0 for x, y in pairs):
        raise ValueError("a tree has at least one node")
    batch = Batch([oriented(x, y, options.direction)[:2] for x, y in pairs], cost)
    tables = batch.tables()
    if not pairs:
        return batch
    if options.strategy == "keyroot_seq":
        _sequential(batch, tables)
    elif options.strategy == "strategy_seq":
        chosen.solve(batch)
    elif options.strategy == "graph_ordered":
        _graph(batch, tables)
    elif options.strategy == "global_wave":
        pk.global_wave(batch, tables)
    elif options.strategy == "level_naive":
        _levels(batch, tables, Options(lanes=("scalar",), budget_bytes=options.budget_bytes))
    else:
        threads = options.cores if options.strategy == "level_adaptive_cpu" else 1
        with ThreadPoolExecutor(threads) if threads > 1 else nullcontext() as pool:
            _levels(batch, tables, options, pool)
    batch.counters.case1 = int((batch.nx * batch.ny).sum())
    return batch
