import numpy as np
import pytest

from canopy.costmodel import MachineProfile, Thresholds, assign, calibrate
from canopy.costs import MatrixCost, NodeCost, WeightedCost
from canopy.functions.structure import pairwise_heights
from canopy.lanes.chosen import plan
from canopy.lanes.engine import LANES, STRATEGIES, Options, dependency_edges, run
from canopy.model import from_depths
from canopy.operators.bounds import lower_of, string_distance, upper_of
from canopy.operators.script import script
from tests.oracles import forest_recursion, random_tree

LEFT, RIGHT = from_depths([0, 1, 2, 2]), from_depths([0, 1, 2, 1])
ALL = [Options(strategy=s) for s in STRATEGIES] + [
    Options(lanes=("packed",)), Options(lanes=("wave",)), Options(lanes=("sweep",)), Options(lanes=("scalar",)), Options(lanes=("wave",), stripe=2),
    Options(direction="left"), Options(direction="auto"), Options(budget_bytes=400), Options(lanes=("tiles",), tile=(2, 3)), Options("level_adaptive_cpu", cores=3),
    Options("level_adaptive_cpu", lanes=("packed", "tiles"), cores=2, tile=(1, 2), thresholds=Thresholds(tiles=2)), Options(thresholds=Thresholds(sweep=3)), Options(lanes=("leaves", "wave")),
    Options(thresholds=MachineProfile(scalar_table=0, scalar_cell=1, packed_cell=1, packed_step=3, sweep_table=0, sweep_step=2, sweep_cell=0.5)),
]


def test_worked_example():
    assert LEFT.reach.tolist() == [3, 3, 2, 3] and RIGHT.reach.tolist() == [3, 2, 2, 3]
    assert LEFT.keyroots.tolist() == [0, 2] and RIGHT.keyroots.tolist() == [0, 1]
    assert LEFT.heights.tolist() == [1, 0] and RIGHT.heights.tolist() == [1, 0]
    b = run([(LEFT, RIGHT)])
    t = b.tables()
    border = sorted(((r + 1) * (c + 1)).item() for r, c in zip(t[3], t[4]))
    assert border == [6, 10, 15, 25] and sorted(t[5].tolist()) == [0, 1, 1, 2]
    assert LEFT.work * RIGHT.work - LEFT.n * RIGHT.n == 14
    assert len(dependency_edges(LEFT, RIGHT)) == 5


def test_height_of_a_root_with_one_child_counts_inner_keyroots():
    # the root's only child is no keyroot, yet there is a keyroot below
    assert LEFT.heights[0] == 1
    assert from_depths([0, 1, 2]).heights.tolist() == [0]


def test_hand_pair():
    codes = {c: k for k, c in enumerate("abcdexf")}
    x = from_depths([0, 1, 2, 2, 1], np.array([codes[c] for c in "abcde"]))
    y = from_depths([0, 1, 1, 1, 2], np.array([codes[c] for c in "acdxf"]))
    assert run([(x, y)]).distance(0) == 3
    kinds = sorted(o[0] for o in script(x, y) if o[0] != "keep")
    assert kinds == ["delete", "insert", "rename"]


@pytest.mark.parametrize("options", ALL, ids=lambda o: f"{o.strategy}-{o.lanes}-{o.direction}-{o.stripe}-{o.budget_bytes}")
def test_every_way_gives_the_brute_force_distance(options):
    rng = np.random.default_rng(5)
    for _ in range(12):
        pairs = [(random_tree(rng, int(rng.integers(1, 9))), random_tree(rng, int(rng.integers(1, 9)))) for _ in range(3)]
        want = [forest_recursion(x, y, lambda i: 1, lambda j: 1, lambda i, j: int(x.labels[i] != y.labels[j])) for x, y in pairs]
        got = run(pairs, None, options)
        assert [got.distance(p) for p in range(3)] == want


def test_costs():
    rng = np.random.default_rng(6)
    for _ in range(15):
        x, y = random_tree(rng, int(rng.integers(1, 8)), 3), random_tree(rng, int(rng.integers(1, 8)), 3)
        for w in ((2, 3, 4), (2, 3, 6)):
            cost = WeightedCost(*w)
            want = forest_recursion(x, y, lambda i: w[1], lambda j: w[0], lambda i, j: w[2] * int(x.labels[i] != y.labels[j]))
            assert run([(x, y)], cost).distance(0) == want == run([(x, y)], cost, Options("keyroot_seq")).distance(0)
        table = {(0, 1): 0.5, (1, 0): 2.5, (None, 2): 3.0, (2, None): 0.25}
        m = MatrixCost(table, default=1.5)
        ren = lambda a, b: 0 if a == b else table.get((a, b), 1.5)
        want = forest_recursion(x, y, lambda i: table.get((int(x.labels[i]), None), 1.5), lambda j: table.get((None, int(y.labels[j])), 1.5), lambda i, j: ren(int(x.labels[i]), int(y.labels[j])))
        for o in (Options(), Options("global_wave"), Options(lanes=("wave",))):
            assert run([(x, y)], m, o).distance(0) == pytest.approx(want)
        n = NodeCost(lambda t, i: 1 + i % 3, lambda t, j: 2 + j % 2, lambda a, i, b, j: (i + j) % 4)
        want = forest_recursion(x, y, lambda i: 1 + i % 3, lambda j: 2 + j % 2, lambda i, j: (i + j) % 4)
        assert run([(x, y)], n).distance(0) == want


def test_axioms_script_and_bounds():
    rng = np.random.default_rng(7)
    trees = [random_tree(rng, int(rng.integers(1, 25)), 3) for _ in range(12)]
    pairs = [(x, y) for x in trees for y in trees]
    b = run(pairs)
    d = np.array([b.distance(p) for p in range(len(pairs))]).reshape(12, 12)
    assert (d.diagonal() == 0).all() and (d == d.T).all()
    assert all(d[i, j] <= d[i, k] + d[k, j] for i in range(12) for j in range(12) for k in range(12))
    for (x, y), v in zip(pairs, d.ravel()):
        assert abs(x.n - y.n) <= v <= x.n + y.n
        assert lower_of(x, y, ("leaves", "height", "sequence", "branches")) <= v <= upper_of(x, y)
        ops = script(x, y)
        assert sum(o[3] for o in ops) == v
        kept = [(o[1], o[2]) for o in ops if o[0] in ("keep", "rename")]
        assert {o[1] for o in ops if o[1] >= 0} == set(range(x.n)) and {o[2] for o in ops if o[2] >= 0} == set(range(y.n))
        for i, j in kept:
            for p, q in kept:
                assert (i < p) == (j < q) and (i < p <= x.reach[i]) == (j < q <= y.reach[j])


def test_structure_invariants_and_theorem():
    rng = np.random.default_rng(8)
    for _ in range(60):
        x, y = random_tree(rng, int(rng.integers(1, 20))), random_tree(rng, int(rng.integers(1, 20)))
        assert (pairwise_heights(x) == x.heights).all() and x.work <= (x.heights.max() + 1) * x.n
        depth: dict[tuple[int, int], int] = {}
        waits: dict[tuple[int, int], list] = {(k, l): [] for k in x.keyroots.tolist() for l in y.keyroots.tolist()}
        for k, l, p, q in dependency_edges(x, y):
            waits[k, l].append((p, q))

        def longest(t):
            if t not in depth:
                depth[t] = max((longest(u) + 1 for u in waits[t]), default=0)
            return depth[t]

        hx, hy = dict(zip(x.keyroots.tolist(), x.heights.tolist())), dict(zip(y.keyroots.tolist(), y.heights.tolist()))
        assert all(longest((k, l)) == hx[k] + hy[l] for k, l in waits)


def test_degenerate():
    chain, star = from_depths(list(range(800))), from_depths([0] + [1] * 3000)
    one = from_depths([0])
    assert run([(chain, one)]).distance(0) == 799 and run([(star, one)]).distance(0) == 3000
    assert run([(star, star)]).distance(0) == 0
    other = from_depths([0], np.array([5]))
    assert run([(one, other)]).distance(0) == 1
    assert run([]).D.size == 0
    with pytest.raises(ValueError):
        run([(one, one)], None, Options(strategy="no such"))
    a, b = np.array([1, 2, 3]), np.array([2, 3, 4, 5])
    assert string_distance(a, b) == 3


def test_chosen_paths():
    rng = np.random.default_rng(12)
    fewer = 0
    for _ in range(15):
        x, y = random_tree(rng, int(rng.integers(2, 40)), 3), random_tree(rng, int(rng.integers(2, 40)), 3)
        a, b = run([(x, y)], None, Options("keyroot_seq")), run([(x, y)], None, Options("strategy_seq"))
        assert (a.matrix(0) == b.matrix(0)).all()
        way, cells = plan(x, y)
        assert cells == b.counters.cells <= min(x.work * y.work, x.mirrored().work * y.mirrored().work)
        assert plan(x, y, (0, 2))[1] <= x.work * y.work
        fewer += cells < a.counters.cells
    assert fewer > 7
    # nodes with two children each, the inner one last here and first there: one path for the whole pair is dear, one for each subtree is not
    comb = from_depths([0, *[d for k in range(1, 40) for d in (k, k)]])
    other = comb.mirrored()
    done = run([(comb, other)], None, Options("strategy_seq"))
    assert done.counters.cells < 0.7 * min(comb.work * other.work, other.work * comb.work) and done.distance(0) == run([(comb, other)]).distance(0)


def test_lane_choice():
    m = MachineProfile()
    one = np.array([1000])
    assert assign(m, one, one, LANES).tolist() == ["sweep"]  # a level of one large table
    assert assign(m, np.array([3]), np.array([3]), LANES).tolist() == ["scalar"]
    many = np.full(500, 30)
    assert set(assign(m, many, many, LANES)) == {"packed"}
    mixed = assign(m, np.append(many, [900, 3000]), np.append(many, [900, 3000]), LANES)
    assert set(mixed[:500]) == {"packed"} and set(mixed[500:]) == {"sweep"}
    assert assign(m, np.array([40_000]), np.array([40_000]), LANES, cores=8).tolist() == ["tiles"]
    # the cheapest cut by rows, against all cuts
    rng = np.random.default_rng(2)
    for _ in range(40):
        r, c = rng.integers(1, 300, 12), rng.integers(1, 300, 12)
        lanes = assign(m, r, c, ("packed", "sweep"))
        alone = m.alone("sweep", r.astype(float), c.astype(float))
        total = lambda out: alone[out].sum() + (r[~out].max(initial=0) * m.packed_step + (r * c)[~out].sum() * m.packed_cell)  # noqa: E731, B023
        cuts = [(r > q) | (alone < r * c * m.packed_cell) for q in [*r.tolist(), 0, 999]]
        assert total(lanes != "packed") <= min(total(q) for q in cuts) + 1e-12


def test_calibrate_on_this_machine(tmp_path):
    m = calibrate(samples=1, sizes=(16, 64, 256))
    m.save(str(tmp_path / "machine.json"))
    assert MachineProfile.load(str(tmp_path / "machine.json")) == m and min(m.scalar_cell, m.packed_cell, m.sweep_step) > 0
    rng = np.random.default_rng(4)
    x, y = random_tree(rng, 80), random_tree(rng, 70)
    assert run([(x, y)], None, Options(thresholds=m)).distance(0) == run([(x, y)]).distance(0)


def test_counters():
    rng = np.random.default_rng(9)
    x, y = random_tree(rng, 60), random_tree(rng, 60)
    a, g, n = (run([(x, y)], None, Options(strategy=s)).counters for s in ("level_adaptive", "global_wave", "level_naive"))
    assert a.cells == g.cells == n.cells == x.work * y.work
    assert a.barriers == x.heights.max() + y.heights.max() + 1 < g.barriers == x.n + y.n - 1
    assert a.peak_cells < g.peak_cells
