"""An optimal edit script: which nodes are deleted, inserted, renamed or kept."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from canopy.costs import CostModel, UnitCost
from canopy.functions.structure import trees_of
from canopy.lanes import alike, single
from canopy.lanes.engine import run
from canopy.lanes.pair import Batch
from canopy.model import EDIT_OPS, Tree
from canopy.operators.distance import BATCH_CELLS, _groups
from canopy.operators.pairs import attach
from canopy.plans.balance import spread

#: Node pairs up to which tables are filled again by plain loops on lists; larger ones by row sweeps.
LISTS = 250_000
#: Cells of tables that are kept at once while pairs of one shape are walked.
WALK_CELLS = 8_000_000


def script(x: Tree, y: Tree, cost: CostModel | None = None) -> list[tuple[str, int, int, float]]:
    """(operation, left node or -1, right node or -1, cost): keep and rename give the node mapping, all costs sum to the distance."""
    return walk(run([(x, y)], cost or UnitCost()), 0)


def walk(batch: Batch, p: int) -> list[tuple[str, int, int, float]]:
    """The script of pair ``p``, all of whose subtree distances are known.

    The root table is filled again and walked back from its far corner; a jump over two subtrees is settled later in the table of their owners,
    which is filled again only then.
    """
    x, y = batch.pairs[p]
    q, x0, y0 = batch.cost.quantum, int(batch.x0[p]), int(batch.y0[p])
    size_x, size_y, labels_x, labels_y = x.sizes.tolist(), y.sizes.tolist(), x.labels.tolist(), y.labels.tolist()
    dele, ins = batch.dele[x0 : x0 + x.n].tolist(), batch.ins[y0 : y0 + y.n].tolist()
    lists = None
    if x.n * y.n <= LISTS:
        lists = single.Sequential(batch, p)
        lists.D = batch.matrix(p).tolist()
    out: list[tuple[str, int, int, float]] = []
    todo = [(0, 0)]  # roots of subtree pairs
    while todo:
        i0, j0 = todo.pop()
        a, b = size_x[i0], size_y[j0]
        if a == b == 1:  # the two leaves meet: nothing else is left of them, so no table is needed
            ren, apart = batch.D[batch.d0[p] + i0 * y.n + j0], dele[i0] + ins[j0]
            if ren == apart:
                out += [("delete", i0, -1, dele[i0] / q), ("insert", -1, j0, ins[j0] / q)]
            else:
                out.append(("rename" if ren or labels_x[i0] != labels_y[j0] else "keep", i0, j0, float(ren) / q))
            continue
        k, l = int(x.owner[i0]), int(y.owner[j0])  # noqa: E741
        r, c = size_x[k], size_y[l]
        T = lists.table(k, l) if lists else single.sweep(batch, np.array([p, k, l, r, c]))
        while a or b:
            i, j = k + r - a, l + c - b
            here = T[a][b]
            if a and here == T[a - 1][b] + dele[i]:
                out.append(("delete", i, -1, dele[i] / q))
                a -= 1
            elif b and here == T[a][b - 1] + ins[j]:
                out.append(("insert", -1, j, ins[j] / q))
                b -= 1
            else:
                sx, sy = size_x[i], size_y[j]
                if sx == a and sy == b:
                    ren = int(here - T[a - 1][b - 1])
                    out.append(("rename" if ren or labels_x[i] != labels_y[j] else "keep", i, j, ren / q))
                    a, b = a - 1, b - 1
                else:
                    todo.append((i, j))
                    a, b = a - sx, b - sy
    return out


#: Operations by number.
NAMES = ("delete", "insert", "rename", "keep")


def walk_alike(batch: Batch, members: np.ndarray) -> tuple[np.ndarray, ...]:
    """What ``walk`` gives for pairs of one shape, all at once: (place in ``members``, operation's number, left node, right node, cost in quanta), each pair's in its order.

    All tables are filled again, cells of all pairs together; then every pair takes its own steps, one in each round.
    """
    s = alike.SideBySide(batch, members)
    s.read()
    x, y, own = s.x, s.y, np.arange(len(members))
    size_x, size_y, owner_x, owner_y = x.sizes, y.sizes, x.owner, y.owner
    labels_x, labels_y = (np.stack([batch.pairs[p][side].labels for p in members], axis=1) for side in (0, 1))
    first = np.zeros((x.n, y.n), np.int64)
    filled, at = [], 0
    for k in x.keyroots.tolist():
        for l in y.keyroots.tolist():  # noqa: E741
            filled.append(s.table(k, l).reshape(-1, len(members)))
            first[k, l], at = at, at + len(filled[-1])
    T = np.concatenate(filled)
    # a pair's open subtree pairs; each is found on a spine cell of its own, so there are at most as many as nodes of the smaller tree
    todo, top = np.zeros((2, min(x.n, y.n) + 1, len(members)), np.int64), np.zeros(len(members), np.int64)
    a, b = np.full(len(members), x.n), np.full(len(members), y.n)
    k, l = np.zeros((2, len(members)), np.int64)  # noqa: E741
    out: list[tuple[np.ndarray, ...]] = []
    while True:
        next_ = np.flatnonzero((a == 0) & (b == 0) & (top > 0))
        if len(next_):
            top[next_] -= 1
            i, j = todo[:, top[next_], next_]
            a[next_], b[next_], k[next_], l[next_] = size_x[i], size_y[j], owner_x[i], owner_y[j]
        p = own[(a > 0) | (b > 0)]
        if not len(p):
            break
        pa_, pb, r, c = a[p], b[p], size_x[k[p]], size_y[l[p]]
        # past the last row or column no node is read: the place only has to exist
        i, j = np.minimum(k[p] + r - pa_, x.n - 1), np.minimum(l[p] + c - pb, y.n - 1)
        cell, width = first[k[p], l[p]] + pa_ * (c + 1) + pb, c + 1
        here = T[cell, p]
        less = (pa_ > 0) & (here == T[np.maximum(cell - width, 0), p] + s.dele[i, p])
        more = ~less & (pb > 0) & (here == T[np.maximum(cell - 1, 0), p] + s.ins[j, p])
        rest = ~less & ~more
        met = rest & (size_x[i] == pa_) & (size_y[j] == pb)
        ren = np.where(met, here - T[np.maximum(cell - width - 1, 0), p], 0)
        other = (ren != 0) | (labels_x[i, p] != labels_y[j, p])
        op = np.select([less, more, met & other], [0, 1, 2], 3)
        cost = np.select([less, more], [s.dele[i, p], s.ins[j, p]], ren)
        done = less | more | met
        out.append((p[done], op[done], np.where(more, -1, i)[done], np.where(less, -1, j)[done], cost[done]))
        jump = rest & ~met
        q = p[jump]
        todo[0, top[q], q], todo[1, top[q], q] = i[jump], j[jump]
        top[q] += 1
        a[p] -= np.where(jump, size_x[i], less | met)
        b[p] -= np.where(jump, size_y[j], more | met)
    who, op, i, j, cost = (np.concatenate(v) for v in zip(*out, strict=True))
    order = np.argsort(who, kind="stable")
    return who[order], op[order], i[order], j[order], cost[order]


def walks(batch: Batch) -> tuple[np.ndarray, ...]:
    """The scripts of all pairs of a batch: (pair, operation's number, left node, right node, cost); a pair's rows lie together in order."""
    out = []
    for members in alike.groups(batch.pairs, WALK_CELLS, work=True):
        if len(members) >= alike.FEW:
            who, op, i, j, cost = walk_alike(batch, members)
            out.append((members[who], op, i, j, cost / batch.cost.quantum))
            continue
        for p in members.tolist():
            ops = walk(batch, p)
            out.append((np.full(len(ops), p), *(np.array(v) for v in zip(*[(NAMES.index(o[0]), *o[1:]) for o in ops], strict=True))))
    return tuple(np.concatenate(v) for v in zip(*out, strict=True))


def edit_script(pairs: DataFrame, trees: DataFrame, cost: CostModel | None = None, keep: bool = False, partitions: int | None = None) -> DataFrame:
    """EDIT_OPS of each pair; with ``keep`` also the nodes that stay as they are."""

    def run_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in _groups(whole, BATCH_CELLS):
                done = run(list(zip(trees_of(b, "l_sizes", "l_label_keys"), trees_of(b, "r_sizes", "r_label_keys"), strict=True)), cost or UnitCost())
                pair, op, i, j, price = walks(done)
                if not keep:
                    pair, op, i, j, price = (v[op != NAMES.index("keep")] for v in (pair, op, i, j, price))
                starts = np.flatnonzero(np.diff(pair, prepend=-1))  # a pair's rows lie together
                step = np.arange(len(pair)) - np.repeat(starts, np.diff(np.append(starts, len(pair))))
                names = pa.DictionaryArray.from_arrays(pa.array(op, pa.int8()), pa.array(NAMES)).cast(pa.string())
                cols = [pa.array(b.column("pair_id").to_numpy()[pair], pa.int64()), pa.array(step, pa.int32()), names, pa.array(i, pa.int32()), pa.array(j, pa.int32()), pa.array(price, pa.float64())]
                yield pa.RecordBatch.from_arrays(cols, ["pair_id", "step", "op", "left_node", "right_node", "cost"])

    a = attach(pairs, trees, ["sizes", "label_keys", "sum_sub"]).withColumn("cost", F.col("l_sum_sub") * F.col("r_sum_sub"))
    a = spread(a, partitions or int(trees.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return a.select("pair_id", "cost", "l_sizes", "l_label_keys", "r_sizes", "r_label_keys").mapInArrow(run_batches, EDIT_OPS)
