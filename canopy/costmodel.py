"""Run-time model of the lanes, the thresholds between them, and the choice of a lane for every table.

``t_single`` is the time of one worker on an r x c table; ``t_striped`` that of ``width`` workers on anti-diagonals, in stripes of ``width`` rows
when there are more rows than workers, with a barrier after each wave.  ``crossings`` gives the table sizes from which the
next larger group of workers stays ahead.  On this engine the groups are: one vector position (packed), one vector sweep over a table of its own,
several cores on tiles; ``t_packed`` is the time of a packed level, and ``assign`` picks lanes from the predicted times.
"""

from __future__ import annotations

import json
import math
import time
from dataclasses import asdict, dataclass

import numpy as np


def t_single(r: float, c: float, tu: float) -> float:
    return r * c * tu


def waves(r, c, width: int):
    """Dependent waves of an r x c table (or of many): all at once if its rows fit, else stripe after stripe."""
    return np.where(np.asarray(r) <= width, r + c - 1, -(-np.asarray(r) // width) * (width + c - 1))


def t_striped(r, c, width: int, tu: float, sync: float) -> float:
    return waves(r, c, width) * (tu + sync)


def t_packed(steps: float, cells: float, overhead: float, tv: float) -> float:
    """A level of packed tables: a fixed cost per step (the most rows of a table) and a small one per cell."""
    return steps * overhead + cells * tv


@dataclass(frozen=True)
class MachineProfile:
    """What a machine costs, in seconds.

    The first seven fields describe groups of workers of three sizes: a cell, barriers, group sizes.  The others describe this engine's lanes on
    one core: what a table, a step (row, wave) and a cell cost in each; packed steps are shared by all tables of a level.
    """

    tu: float = 1.0e-9
    sync_warp: float = 2.0e-9
    sync_block: float = 2.0e-8
    sync_multi: float = 1.0e-6
    warp: int = 32
    block: int = 256
    blocks: int = 8
    scalar_table: float = 1.0e-4
    scalar_cell: float = 6.3e-7
    packed_step: float = 1.1e-4
    packed_cell: float = 4.6e-8
    sweep_table: float = 1.2e-4
    sweep_step: float = 2.6e-5
    sweep_cell: float = 1.8e-8
    wave_step: float = 6.8e-5
    wave_cell: float = 1.1e-7

    def times(self, n):
        """The four curves at n x n tables (a number or an array)."""
        return (
            t_single(n, n, self.tu),
            t_striped(n, n, self.warp, self.tu, self.sync_warp),
            t_striped(n, n, self.block, self.tu, self.sync_block),
            t_striped(n, n, self.block * self.blocks, self.tu, self.sync_multi),
        )

    def alone(self, lane: str, r: np.ndarray, c: np.ndarray, cores: int = 1) -> np.ndarray:
        """Predicted seconds of each table in a lane that takes one table at a time."""
        cells = r * c
        if lane == "scalar":
            return self.scalar_table + cells * self.scalar_cell
        if lane == "sweep":
            return self.sweep_table + r * self.sweep_step + cells * self.sweep_cell
        if lane == "wave":
            return (r + c) * self.wave_step + cells * self.wave_cell
        high, wide = -(-r // TILE_ROWS), -(-c // TILE_COLUMNS)
        tile = np.minimum(r, TILE_ROWS) * (self.sweep_step + np.minimum(c, TILE_COLUMNS) * self.sweep_cell)
        return self.sweep_table + (high * wide / cores + high + wide) * tile

    def save(self, path: str) -> None:
        with open(path, "w", encoding="utf-8") as f:
            json.dump(asdict(self), f)

    @staticmethod
    def load(path: str) -> "MachineProfile":
        with open(path, encoding="utf-8") as f:
            return MachineProfile(**json.load(f))


def crossings(machine: MachineProfile, most: int = 1 << 16) -> tuple[float, float, float]:
    """The three sizes from which the next group stays cheaper up to ``most`` (infinite: never)."""
    n = np.arange(1, most + 1)
    curves = np.array(machine.times(n)).T
    out = []
    for a, b in zip(curves.T[:-1], curves.T[1:], strict=True):
        behind = np.flatnonzero(b >= a)
        last = behind[-1] if len(behind) else -1
        out.append(float(n[last + 1]) if last + 1 < len(n) else math.inf)
    return tuple(out)


#: Rows and columns of a tile.
TILE_ROWS, TILE_COLUMNS = 256, 4096


def assign(machine: MachineProfile, r: np.ndarray, c: np.ndarray, allowed: tuple[str, ...], cores: int = 1) -> np.ndarray:
    """The lane of each table of one level, by predicted time.

    A table that is faster alone than as cells of a pack leaves it.  Of the rest, those with the most rows set the number of packed steps: taking the
    tallest ones out costs their time alone and saves the steps that only they need, so the cheapest cut of the tables by rows is taken.
    """
    single = [x for x in allowed if x not in ("packed", "leaves") and (x != "tiles" or cores > 1 or allowed == ("tiles",))]
    if not single:
        return np.full(len(r), "packed", dtype=object)
    times = np.array([machine.alone(x, r.astype(float), c.astype(float), cores) for x in single])
    lane, alone = np.array(single, dtype=object)[times.argmin(0)], times.min(0)
    if "packed" not in allowed:
        return lane
    inside = r * c * machine.packed_cell
    rest = np.flatnonzero(alone >= inside)
    order = rest[np.argsort(-r[rest], kind="stable")]
    rows = np.append(r[order], 0)
    out_cost = np.concatenate(([0.0], np.cumsum(alone[order])))
    in_cost = inside[order].sum() - np.concatenate(([0.0], np.cumsum(inside[order])))
    cut = int(np.argmin(out_cost + rows * machine.packed_step + in_cost))
    lane[order[cut:]] = "packed"
    return lane


def level_seconds(machine: MachineProfile, r: np.ndarray, c: np.ndarray, allowed: tuple[str, ...], cores: int = 1) -> float:
    """Predicted seconds of one level under ``assign``."""
    lane = assign(machine, r, c, allowed, cores)
    pack = lane == "packed"
    total = t_packed(float(r[pack].max(initial=0)), float((r[pack] * c[pack]).sum()), machine.packed_step, machine.packed_cell)
    for x in set(lane[~pack].tolist()):
        total += float(machine.alone(x, r[lane == x].astype(float), c[lane == x].astype(float), cores).sum())
    return total


@dataclass(frozen=True)
class Thresholds:
    """Lane choice by fixed sizes instead of predicted times: a square root of cells from which each next lane takes over."""

    sweep: float = 64.0
    tiles: float = 8192.0

    def lanes(self, r: np.ndarray, c: np.ndarray, allowed: tuple[str, ...]) -> np.ndarray:
        n = np.sqrt((r * c).astype(float))
        lane = np.full(len(r), allowed[0], dtype=object)
        for name, least in (("sweep", self.sweep), ("tiles", self.tiles)):
            if name in allowed:
                lane[n >= least] = name
        return lane


def choose_lane(n: float, th: tuple[float, float, float]) -> str:
    """The group of workers for a table of size n by three thresholds: thread, warp, block or multi."""
    return ("thread", "warp", "block", "multi")[sum(n >= t for t in th)]


def calibrate(samples: int = 3, sizes: tuple[int, ...] = (24, 96, 384)) -> MachineProfile:
    """Measure every lane here: seconds per table, step and cell by least squares over square tables of some sizes, alone and in a crowd.

    Only speed depends on the result, never a distance.  ``save`` keeps it for a cluster of like machines.
    """
    from canopy.lanes import packed as pk
    from canopy.lanes import single
    from canopy.lanes.pair import Batch
    from canopy.model import from_depths

    rng = np.random.default_rng(7)

    def tree(n: int):
        d = [0]
        for _ in range(n - 1):
            d.append(int(rng.integers(1, min(d[-1] + 2, 20))))
        return from_depths(d, rng.integers(0, 5, n))

    def seconds(n: int, k: int, run) -> float:
        x, y = tree(n), tree(n)
        b = Batch([(x, y)] * k)
        b.D[:] = 1
        t = np.array([np.arange(k), [0] * k, [0] * k, [n] * k, [n] * k, [0] * k])
        best = math.inf
        for _ in range(samples):
            start = time.perf_counter()
            run(b, t)
            best = min(best, time.perf_counter() - start)
        return best

    def fit(rows: list[tuple[list[float], float]]) -> list[float]:
        a, b = np.array([r for r, _ in rows], float), np.array([t for _, t in rows])
        weight = 1 / b  # relative errors count alike at all sizes
        return [max(float(v), 1e-10) for v in np.linalg.lstsq(a * weight[:, None], np.ones(len(b)), rcond=None)[0]]

    each = lambda f: lambda b, t: f(b, t[:, 0])
    small = [n for n in sizes if n <= 128] + [48]
    scalar = fit([([1, n * n], seconds(n, 1, each(single.scalar))) for n in small])
    sweep = fit([([1, n, n * n], seconds(n, 1, each(single.sweep))) for n in (*sizes, 768)])
    wave = fit([([2 * n, n * n], seconds(n, 1, each(single.wave))) for n in sizes])
    crowd = [(n, k) for n in sizes for k in (1, max(2, 1_500_000 // (n * n)))]
    packed = fit([([n, k * n * n], seconds(n, k, pk.packed)) for n, k in crowd])
    return MachineProfile(
        tu=scalar[1], sync_warp=sweep[1], sync_block=wave[0], sync_multi=0.2, scalar_table=scalar[0], scalar_cell=scalar[1], packed_step=packed[0], packed_cell=packed[1],
        sweep_table=sweep[0], sweep_step=sweep[1], sweep_cell=sweep[2], wave_step=wave[0], wave_cell=wave[1],
    )
