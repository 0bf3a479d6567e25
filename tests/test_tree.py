import numpy as np
import pytest

from extremagrid.baselines.structures import BinaryTree, DeflateTile, PlainTile, ThresholdForest, TwoColourTree, ValueCube, ZoneTile, from_bytes, to_bytes
from extremagrid.functions.bits import RankedBits
from extremagrid.functions.splitcodes import SplitCodes, histogram, slc_cost, slc_widths
from extremagrid.operators import tree as tree_module
from extremagrid.operators.tree import Codec, ExtremaTree, sequences
from extremagrid.operators.volume import ExtremaVolume

WORKED = np.array([[int(x) for x in row.split()] for row in """5 5 4 4 4 4 4 4
5 4 4 4 4 4 4 4
4 4 4 4 3 3 3 3
4 4 4 4 3 3 3 3
3 3 3 3 2 2 2 2
3 3 3 3 2 2 2 2
2 2 3 3 2 2 2 2
2 2 2 2 2 2 2 2""".splitlines()])  # fmt: skip


def test_worked_example():
    s = sequences(WORKED, (2, 2, 2))
    assert "".join(map(str, s["shape"])) == "1110100000000001"
    assert s["maxima"].tolist() == [0, 1, 2, 3, 0, 1, 1, 1, 0, 0, 1, 1, 0, 0, 1, 0, 0, 0, 0, 1, 0, 0, 1, 1]
    assert s["minima"].tolist() == [2, 1, 0, 0, 0]
    two = sequences(WORKED, (4, 2))
    assert "".join(map(str, two["shape"])) == "1000000000000100"
    assert two["minima"].tolist() == [2, 0]
    for fanouts in ((2, 2, 2), (4, 2)):
        t = ExtremaTree.build(WORKED, fanouts)
        assert t.cells(np.array([6, 7]), np.array([3, 7])).tolist() == [3, 2]
        area = lambda box: int(((box[:, 1] - box[:, 0] + 1) * (box[:, 3] - box[:, 2] + 1)).sum())
        assert [area(t.search(2, 7, 1, 4, 3, 4)), area(t.search(0, 7, 0, 7, 3, 4)), area(t.search(0, 7, 0, 7, 2, 2))] == [16, 39, 22]
        assert t.extrema(2, 7, 1, 4) == (2, 4)


@pytest.mark.parametrize("fanouts", [(2,) * 4, (4, 2, 2), (4, 4), (2, 8)])
@pytest.mark.parametrize("codec", [Codec(), Codec("dense", None, "own"), Codec("none", 1, "own_minus_one", True), Codec(code_scope="level"), Codec(max_widths=(3, 9, 40), min_widths=(1, 50))])
@pytest.mark.parametrize("top", [0, 1, 3, 1 << 40])
def test_random_blocks(fanouts, codec, top):
    rng = np.random.default_rng(top + len(fanouts))
    m = rng.integers(-1 if top else 0, top + 1, (16, 16))
    m[:8, :8] = m[0, 0]
    t = ExtremaTree.build(m, fanouts, codec)
    assert (t.decode() == m).all()
    r, c = np.indices(m.shape)
    assert (t.cells(r.ravel(), c.ravel()) == m.ravel()).all()
    for _ in range(10):
        r1, r2 = sorted(rng.integers(0, 16, 2))
        c1, c2 = sorted(rng.integers(0, 16, 2))
        vb, ve = sorted(rng.choice(m.ravel(), 2))
        mask = np.zeros_like(m)
        for a, b, x, y in t.search(r1, r2, c1, c2, vb, ve):
            mask[a : b + 1, x : y + 1] += 1
        part = m[r1 : r2 + 1, c1 : c2 + 1]
        want = np.zeros_like(m)
        want[r1 : r2 + 1, c1 : c2 + 1] = (part >= vb) & (part <= ve)
        assert (mask == want).all()
        assert t.extrema(r1, r2, c1, c2) == (part.min(), part.max())
        assert t.exists(r1, r2, c1, c2, vb, ve) == bool(want.any())
    assert len(t.search(3, 2, 0, 1, 0, 9)) == 0 and len(t.search(0, 1, 0, 1, 5, 4)) == 0


@pytest.mark.parametrize("directory", ["none", "sparse", "dense"])
def test_rank_and_select(directory):
    bits = np.random.default_rng(1).integers(0, 2, 3001).astype(np.uint8)
    b = RankedBits.from_bytes(RankedBits(bits, directory).to_bytes())
    assert (b.rank1(np.arange(3001)) == bits.cumsum()).all() and b.rank1(-1) == 0
    assert (b.select1(np.arange(1, bits.sum() + 1)) == np.flatnonzero(bits)).all()


def test_split_codes():
    rng = np.random.default_rng(2)
    v = (rng.pareto(0.4, 2000) * 3).clip(0, 2.0**61).astype(np.uint64)
    for levels in (1, 3, None):
        codes = SplitCodes.from_bytes(SplitCodes(v, levels).to_bytes())
        assert (codes.decode().astype(np.uint64) == v).all()
    h = histogram(v)
    assert slc_cost(h, slc_widths(h, None)) <= slc_cost(h, slc_widths(h, 3)) <= slc_cost(h, slc_widths(h, 1))
    assert SplitCodes(np.zeros(0, np.uint64)).n == 0


def cells_in(found):
    return [(r, c) for a, b, e, f in found for r in range(a, b + 1) for c in range(e, f + 1)]


@pytest.mark.parametrize("top", [1, 6, 40])
def test_baselines_agree(top):
    """Every structure, also read back from bytes: all cells, and many windows at once, against brute force."""
    rng = np.random.default_rng(top)
    m = rng.integers(0, top, (16, 16))
    m[:8, 4:] = m[0, 0]
    r, c = (x.ravel() for x in np.indices(m.shape))
    boxes = np.sort(rng.integers(0, 16, (40, 2, 2)), axis=2).reshape(-1, 4)
    vb = rng.integers(-1, top + 1, 40)
    ve = vb + rng.integers(-1, top, 40)
    for made in (ThresholdForest(m, (2,) * 4), ThresholdForest(m, (4, 2, 2)), ValueCube(m), PlainTile(m), DeflateTile(m), ZoneTile(m)):
        for s in (made, type(made).of(from_bytes(to_bytes(made.arrays())))):
            assert (s.cells(r, c) == m.ravel()).all() and s.size_bits() == made.size_bits()
            lane, found = s.search_many(boxes, vb, ve)
            for k, (r1, r2, c1, c2) in enumerate(boxes):
                got = cells_in(found[lane == k])
                assert len(got) == len(set(got)) and set(got) == {(a, b) for a in range(r1, r2 + 1) for b in range(c1, c2 + 1) if vb[k] <= m[a, b] <= ve[k]}
    ones = (m > 4).astype(int)
    for made in (BinaryTree(ones, (2,) * 4), TwoColourTree(ones, (2,) * 4), BinaryTree(ones, (4, 4)), TwoColourTree(ones, (2, 2, 4))):
        s = type(made).of(from_bytes(to_bytes(made.arrays())))
        assert (s.cells(r, c) == ones.ravel()).all()
        lane, found = s.search_many(boxes, np.ones(40), np.ones(40))
        for k, (r1, r2, c1, c2) in enumerate(boxes):
            assert sorted(cells_in(found[lane == k])) == [(a, b) for a in range(r1, r2 + 1) for b in range(c1, c2 + 1) if ones[a, b]]


def test_refused_forest():
    with pytest.raises(ValueError):
        ThresholdForest(np.arange(256).reshape(16, 16), (2,) * 4, most=1000)


def built_recursively(matrix, fanouts):
    """The three sequences by recursion over one block after the other, level lists joined at the end."""
    levels = [([], [], []) for _ in fanouts]

    def block(r0, c0, side, depth):
        part = matrix[r0 : r0 + side, c0 : c0 + side]
        return int(part.max()), int(part.min())

    todo = [(0, 0, len(matrix))]
    for depth, k in enumerate(fanouts):
        below, (bits, gaps, lows) = [], levels[depth]
        for r0, c0, side in todo:
            top, low = block(r0, c0, side, depth)
            if top == low:
                continue
            step = side // k
            for i in range(k):
                for j in range(k):
                    high, least = block(r0 + i * step, c0 + j * step, step, depth + 1)
                    gaps.append(top - high)
                    if depth + 1 < len(fanouts):
                        bits.append(int(high != least))
                        if high != least:
                            lows.append(least - low)
                            below.append((r0 + i * step, c0 + j * step, step))
        todo = below
    return [[x for level in levels for x in level[k]] for k in range(3)]


@pytest.mark.parametrize("fanouts", [(2,) * 4, (4, 2, 2), (4, 4), (2, 8)])
def test_sequences_against_recursion(fanouts):
    rng = np.random.default_rng(7)
    for density in (0.02, 0.3, 1.0):
        m = rng.integers(0, 9, (16, 16)) * (rng.random((16, 16)) < density)
        s = sequences(m, fanouts)
        assert [s["shape"].tolist(), s["maxima"].tolist(), s["minima"].tolist()] == built_recursively(m, fanouts)


@pytest.mark.parametrize("k,h", [(2, 4), (4, 2)])
def test_closed_forms_of_lengths(k, h):
    """A uniform block has no sequences; one whose cells all differ has all nodes."""
    side = k**h
    for m in (np.zeros((side, side), np.int64), np.full((side, side), 7)):
        s = sequences(m, (k,) * h)
        assert not len(s["shape"]) and not len(s["maxima"]) and not len(s["minima"])
    s = sequences(np.random.default_rng(1).permutation(side * side).reshape(side, side), (k,) * h)
    every = (k ** (2 * h + 2) - k**2) // (k**2 - 1)
    assert len(s["maxima"]) == every and len(s["shape"]) == every - side * side == len(s["minima"])


@pytest.mark.parametrize("base", ["parent", "own", "own_minus_one"])
def test_values_and_extremes_of_many_windows(base):
    rng = np.random.default_rng(12)
    m = rng.integers(-5, 6, (16, 16)) * (rng.random((16, 16)) < 0.5)
    m[8:, :8] = 3
    for fanouts in ((2,) * 4, (4, 4)):
        tree = ExtremaTree.build(m, fanouts, Codec(min_base=base))
        boxes = np.sort(rng.integers(0, 16, (50, 2, 2)), axis=2).reshape(-1, 4)
        vb = rng.integers(-6, 6, 50)
        vb[:5], ve = np.iinfo(np.int64).min, vb + rng.integers(0, 6, 50)
        ve[:5] = np.iinfo(np.int64).max
        lane, row, col, value = tree.values_in(boxes, vb, ve)
        low, high = tree.extrema_many(boxes)
        for k, (r1, r2, c1, c2) in enumerate(boxes):
            part = m[r1 : r2 + 1, c1 : c2 + 1]
            want = [(a, b, m[a, b]) for a in range(r1, r2 + 1) for b in range(c1, c2 + 1) if vb[k] <= m[a, b] <= ve[k]]
            assert sorted(zip(row[lane == k], col[lane == k], value[lane == k])) == want
            assert (low[k], high[k]) == (part.min(), part.max())


@pytest.mark.parametrize("fanouts", [(2, 2, 2, 2), (4, 2, 2), (16,)])
def test_many_windows_in_one_walk(fanouts, monkeypatch):
    monkeypatch.setattr(tree_module, "FRONT_CELLS", 300)  # several parts
    rng = np.random.default_rng(3)
    matrix = rng.integers(0, 6, (16, 16)) * (rng.random((16, 16)) < 0.6)
    tree = ExtremaTree.build(matrix, fanouts)
    boxes = np.sort(rng.integers(0, 16, (60, 2, 2)), axis=2).reshape(-1, 4)
    boxes[0] = (5, 4, 0, 15)  # reversed
    vb = rng.integers(0, 5, 60)
    ve = vb + rng.integers(-1, 4, 60)
    lane, found = tree.search_many(boxes, vb, ve)
    once, _ = tree.search_many(boxes, vb, ve, first=True)
    for k, (r1, r2, c1, c2) in enumerate(boxes):
        want = {(r, c) for r in range(r1, r2 + 1) for c in range(c1, c2 + 1) if vb[k] <= matrix[r, c] <= ve[k]}
        got = [(r, c) for a, b, e, f in found[lane == k] for r in range(a, b + 1) for c in range(e, f + 1)]
        assert len(got) == len(set(got)) and set(got) == want
        assert (k in once) == bool(want) == tree.exists(r1, r2, c1, c2, vb[k], ve[k])


@pytest.mark.parametrize("directory", ["none", "sparse", "dense"])
@pytest.mark.parametrize("n", [1, 255, 256, 5000])
def test_rank_of_few_and_of_many_positions(directory, n):
    bits = np.random.default_rng(n).integers(0, 2, n).astype(np.uint8)
    want = bits.cumsum()
    for ranked in (RankedBits(bits, directory), RankedBits.from_bytes(RankedBits(bits, directory).to_bytes())):
        assert ranked.rank1(np.arange(n)).tolist() == want.tolist()
        assert [int(ranked.rank1(np.array([k]))[0]) for k in range(0, n, 97)] == want[::97].tolist()
        assert int(ranked.rank1(np.array([-1]))[0]) == 0 and ranked.ones == want[-1] and int(ranked.rank1(n - 1)) == want[-1]


@pytest.mark.parametrize("fanouts", [(2, 2, 2), (4, 2), (8,)])
def test_volumes(fanouts):
    """Three axes: every cell, and many boxes at once, against brute force."""
    rng = np.random.default_rng(21)
    cube = rng.integers(0, 5, (8, 8, 8)) * (rng.random((8, 8, 8)) < 0.4)
    cube[:4, :4] = 2
    for base in ("parent", "own", "own_minus_one"):
        v = ExtremaVolume.build(cube, fanouts, Codec(min_base=base))
        places = np.argwhere(cube >= 0)
        assert (v.at(places) == cube.ravel()).all()
        ends = np.sort(rng.integers(0, 8, (30, 3, 2)), axis=2)
        vb = rng.integers(-1, 5, 30)
        ve = vb + rng.integers(-1, 4, 30)
        lane, low, high = v.boxes(ends[:, :, 0], ends[:, :, 1], vb, ve)
        for k in range(30):
            seen = np.zeros(cube.shape, int)
            for a, b in zip(low[lane == k], high[lane == k]):
                seen[a[0] : b[0] + 1, a[1] : b[1] + 1, a[2] : b[2] + 1] += 1
            want = (cube >= vb[k]) & (cube <= ve[k])
            outside = np.ones(cube.shape, bool)
            outside[tuple(slice(x, y + 1) for x, y in ends[k])] = False
            assert (seen == (want & ~outside)).all()
    assert (ExtremaVolume.build(np.full((8, 8, 8), 3), fanouts).at(places) == 3).all()
